"""Removal of repeated passages by two-stage suffix sorting.

Every byte covered by a string of `LENGTH` bytes that also starts anywhere else is removed. A string's key is the least hash
of the grams in it, so equal strings have equal keys. Neighbouring starts share the gram and make a run; only keys seen at
two places matter. Their runs, with the text that their strings need, are dealt by key. Each task sorts its starts as suffixes, cut at
`LENGTH` bytes, in two stages: suffixes smaller than their successors are sorted directly, the others are induced from them by
scanning buckets of first bytes in order. Each run's text ends in a byte that is smaller than all, so its suffixes are strings
of their own and their order is that of their first `LENGTH` bytes, whatever follows in the document. Common prefixes of
neighbours in the order are then computed, up to `LENGTH`, and starts with one of that length are repeated.

Texts that are copies of another as a whole are found by digest before, and one of them stands for all. So does, in the order,
the first of those runs in a part of a key that have one text. Equal strings have the key's gram at the same place, so a key with many starts is sorted in slices by that place. Keys with more than twice `BLOCK`
runs are split over tasks: what is repeated within a part is marked there, and each part's distinct strings are then counted
over all parts by their 128-bit hashes, so that nothing is lost and no task grows with a key.

The same is done on words where asked for: a word is eight bytes of its hash, so strings of `LENGTH` bytes that start at words are
50 words in a row, whatever white space is between them. From its first word to its last, what they cover goes. op10's counts
and digest are of bytes alone; its text and passages are of both.

Defined cases: null and empty texts have no bytes and nothing removed; texts shorter than `LENGTH` lose nothing; repeated
rows are copies of each other, and rows that share an id or have none are texts of their own; matches are of bytes, so a cut may fall within a character (`deduplicated` drops such halves);
an empty table gives an empty result; texts of any length are taken whole; other columns pass through `deduplicated`.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from numpy.lib.stride_tricks import sliding_window_view
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .jaccard import _ranges, hashed_words, mark_of, marked, mix
from .packing import plain_texts, slices
from .session import discard, lean, materialize, table

LENGTH = 400
GRAM = 100
#: Runs in one part of a key, starts that are sorted together and bytes of their keys' text, bytes of text handled at once.
BLOCK, SORTED, ROOM, SLICE = 16_384, 60_000, 1_000_000, 500_000
FILTER_BITS = 1 << 22
JUDGED = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_passages", "text"]
_ODD = np.uint64(0x9E3779B97F4A7C15)
_BYTE = mix(np.arange(256, dtype=np.uint64) + np.uint64(11))


class Unit(NamedTuple):
    """What strings are made of and start at: bytes, or words as eight bytes of their hashes. All strings have LENGTH bytes."""

    width: int
    gram: int

    @property
    def length(self) -> int:
        return LENGTH // self.width


BYTES, WORDS = Unit(1, GRAM), Unit(8, 16)


def gram_hashes(data: np.ndarray, gram: int = GRAM) -> np.ndarray:
    """Hashes of all grams of the bytes (or hashes of words), by joining grams of powers of two."""
    n = len(data) - gram + 1
    part, size, scale = _BYTE[data] if data.dtype == np.uint8 else data, 1, _ODD
    total, done = None, 0
    while True:
        if gram & size:
            piece = part[done : done + n]
            total = piece.copy() if total is None else total * scale + piece
            done += size
        if size * 2 > gram:
            return mix(total)
        part = part[:-size] * scale + part[size:]
        size, scale = size * 2, scale * scale + np.uint64(2)


def window_minima(values: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """The least value of each window and where it stands first. Values are compared without as many low bits as a place in a
    window takes, so that value and place are one number; of those equal without them the first is taken.

    Blocks are as wide as windows: a window is the end of a block and the beginning of the next one.
    """
    n, bits = len(values) - width + 1, np.uint64(width.bit_length())
    own = np.full(-(-len(values) // width) * width, np.iinfo(np.uint64).max)
    own[: len(values)] = values >> bits << bits
    own = own.reshape(-1, width)
    own[:] |= np.arange(width, dtype=np.uint64)
    head = np.minimum.accumulate(own, axis=1).reshape(-1)[width - 1 : width - 1 + n]
    tail = np.minimum.accumulate(own[:, ::-1], axis=1)[:, ::-1].reshape(-1)[:n]
    later = head >> bits < tail >> bits
    block = np.repeat(np.arange(0, len(values), width), width)
    place = np.where(later, head, tail) & ((np.uint64(1) << bits) - np.uint64(1))
    place = place.astype(np.int64) + np.where(later, block[width - 1 : width - 1 + n], block[:n])
    return values[place], place


def key_runs(data: np.ndarray, sizes: np.ndarray, unit: Unit = BYTES) -> tuple[np.ndarray, ...]:
    """For texts one after another: text, key, first and last start (within the text) of each run of starts with one key."""
    none = np.zeros(0, np.int64)
    if not (sizes >= unit.length).any():
        return none, none.astype(np.uint64), none, none
    least, where = window_minima(gram_hashes(data, unit.gram), unit.length - unit.gram + 1)
    n = np.maximum(sizes - unit.length + 1, 0)
    first = np.cumsum(sizes) - sizes
    text, at = np.repeat(np.arange(len(sizes)), n), _ranges(first, n)
    start, where = at - first[text], where[at]
    begin = np.nonzero(np.append(True, (where[1:] != where[:-1]) | (text[1:] != text[:-1])))[0]
    end = np.append(begin[1:], len(at)) - 1
    return text[begin], least[at[begin]], start[begin], start[end]


def bytes_of(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    plain = plain_texts(texts)
    sizes = pc.binary_length(plain).to_numpy(zero_copy_only=False).astype(np.int64)
    offsets = np.frombuffer(plain.buffers()[1], np.int64)[plain.offset : plain.offset + len(plain) + 1]
    return np.frombuffer(plain.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]], sizes


def units_of(texts: pa.Array, unit: Unit) -> tuple[np.ndarray, np.ndarray]:
    """The units of all texts one after another, and each text's number of them. No word has a byte of 255, as UTF-8 has none."""
    if unit.width == 1:
        return bytes_of(texts)
    data, _, sizes = hashed_words(plain_texts(texts))
    raw = data.view(np.uint8)
    raw[raw == 255] = 0
    return data, sizes


def describe(docs: DataFrame, unit: Unit = BYTES) -> DataFrame:
    """doc_id, mark, n_bytes, n_units, d1 and d2 (digest), sha, and the runs: keys, firsts, lasts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text", SLICE):
                data, sizes = bytes_of(batch.column("text"))
                own, n_units = units_of(batch.column("text"), unit) if unit.width > 1 else (data, sizes)
                text, key, first, last = key_runs(own, n_units, unit)
                ends = np.cumsum(sizes).tolist()
                raw = memoryview(np.ascontiguousarray(data))
                sha = [hashlib.sha256(raw[e - n : e]).digest() for e, n in zip(ends, sizes.tolist(), strict=True)]
                short = np.frombuffer(b"".join(sha), "<i8").reshape(-1, 4)
                at = pa.array(np.append(0, np.cumsum(np.bincount(text, minlength=len(sizes)))), pa.int32())
                lists = [pa.ListArray.from_arrays(at, pa.array(x)) for x in (key.view(np.int64), first, last)]
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id"), batch.column("mark"), pa.array(sizes), pa.array(n_units), pa.array(short[:, 0].copy()), pa.array(short[:, 1].copy()), pa.array([x.hex() for x in sha]), *lists],
                    ["doc_id", "mark", "n_bytes", "n_units", "d1", "d2", "sha", "keys", "firsts", "lasts"],
                )

    kinds = "doc_id long, mark long, n_bytes long, n_units long, d1 long, d2 long, sha string, keys array<long>, firsts array<long>, lasts array<long>"
    return marked(docs).mapInArrow(lean(run), kinds)


def with_text(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """wanted (mark and others) with the text. A filter of fixed size keeps most other texts from being shuffled."""
    spot = F.pmod(F.col("mark"), F.lit(FILTER_BITS))
    words = wanted.select(spot.alias("s")).groupBy(F.floor(F.col("s") / 64).cast("int").alias("w")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("s") % 64).cast("int"))).alias("b"))
    bits = np.zeros(FILTER_BITS // 64, np.uint64)
    for r in words.collect():  # FILTER_BITS / 64 rows at most
        bits[r["w"]] = np.uint64(r["b"] & 0xFFFFFFFFFFFFFFFF)

    def some(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            s = batch.column("mark").to_numpy(zero_copy_only=False) % FILTER_BITS
            hit = (bits[s // 64] >> (s % 64).astype(np.uint64)) & np.uint64(1)
            yield batch.filter(pa.array(hit.astype(bool)))

    near = marked(docs).select("mark", "text").mapInArrow(lean(some), "mark long, text string")
    # shuffled even if wanted is small: a broadcast would put two functions in one stage, with two workers a task
    return near.join(wanted.hint("merge"), "mark")


def contexts(docs: DataFrame, runs: DataFrame, unit: Unit = BYTES) -> DataFrame:
    """key, part, parts, mark, first, starts and text (words: their hashes) of each run. runs: mark and runs array<struct<key, parts, first, last>>."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text", SLICE):
                own = batch.column("runs")
                row = np.repeat(np.arange(batch.num_rows), pc.list_value_length(own).to_numpy(zero_copy_only=False))
                flat = own.flatten()
                key, parts, first, last = (flat.field(k).to_numpy(zero_copy_only=False) for k in range(4))
                data, sizes = units_of(batch.column("text"), unit)
                raw, begin = memoryview(np.ascontiguousarray(data)).cast("B"), (np.cumsum(sizes) - sizes)[row]
                end = last + unit.length
                text = [bytes(raw[a:b]) for a, b in zip(((begin + first) * unit.width).tolist(), ((begin + end) * unit.width).tolist(), strict=True)]
                doc = batch.column("mark").to_numpy(zero_copy_only=False)[row]
                part = (mix(doc.astype(np.uint64) * _ODD + first.astype(np.uint64)) % parts.astype(np.uint64)).astype(np.int32)
                out = [pa.array(x) for x in (key, part, parts.astype(np.int32), doc, first, (last - first + 1).astype(np.int32))]
                yield pa.RecordBatch.from_arrays([*out, pa.array(text, pa.binary())], ["key", "part", "parts", "mark", "first", "starts", "text"])

    found = with_text(docs, runs).select("mark", "text", "runs")
    return found.mapInArrow(lean(run), "key long, part int, parts int, mark long, first long, starts int, text binary")


def smaller_than_successor(data: np.ndarray) -> np.ndarray:
    """Of each position, whether its suffix is smaller than the next one; equal bytes take the answer of the next position. data
    ends in 0, the smallest byte."""
    differ = np.nonzero(data[1:] != data[:-1])[0]
    rise = np.zeros(len(data), bool)
    known = np.repeat(data[differ] < data[differ + 1], np.diff(differ, prepend=-1))
    rise[: len(known)] = known
    return rise


def two_stage(data: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts in the order of their strings of LENGTH bytes, and each one's common prefix with the one before, LENGTH at most.

    data holds strings that each end in a 0, which they don't have elsewhere, and LENGTH more zeros at the end. Every start has
    LENGTH bytes of its string. Starts, and the positions between a start and the next one that is smaller than its successor
    or ends the string, are in the order; strings that are equal for LENGTH bytes stand together in it.
    """
    windows = sliding_window_view(data, LENGTH)
    ends = data == 0
    # bases of induction: positions smaller than their successors, and ends of strings
    base = np.nonzero((smaller_than_successor(data) | ends)[: len(windows)])[0]
    target = np.repeat(base, np.diff(base, prepend=-1))[starts]
    way = target - starts
    falling, hit = np.zeros(len(data), bool), np.zeros(len(data), bool)
    falling[_ranges(starts[way > 0], way[way > 0])] = True
    hit[target] = True
    last, direct = np.nonzero(hit & ends)[0], np.nonzero(hit & ~ends)[0]
    strings = np.ascontiguousarray(windows[direct]).view(f"S{LENGTH}")[:, 0]
    direct = direct[np.argsort(strings, kind="stable")]
    del strings
    cuts = np.searchsorted(data[direct], np.arange(257))
    # each byte's part of heads: those larger than their successors, in the order of what follows
    sizes = np.bincount(data[falling], minlength=256)
    begin = np.cumsum(sizes) - sizes
    heads, filled = np.zeros(sizes.sum(), np.int64), begin.copy()
    order: list[np.ndarray] = []
    for byte in range(256):
        # those larger than their successors come first, in the order of runs of the byte and then of what follows
        level = heads[begin[byte] : filled[byte]]
        scanned = [last] if not byte else []
        while len(level):
            scanned.append(level)
            back = level[level > 0] - 1
            level = back[falling[back] & (data[back] == byte)]
        scanned.append(direct[cuts[byte] : cuts[byte + 1]])
        bucket = np.concatenate(scanned)
        order.append(bucket)
        back = bucket[bucket > 0] - 1
        back = back[falling[back] & (data[back] > byte)]
        if len(back):
            first = data[back]
            by, n = np.argsort(first, kind="stable"), np.bincount(first, minlength=256)
            heads[np.repeat(filled - (np.cumsum(n) - n), n) + np.arange(len(by))] = back[by]
            filled += n
    ranked = np.concatenate(order)
    real = np.zeros(len(data), bool)
    real[starts] = True
    ranked = ranked[real[ranked]]
    return ranked, common_prefixes(windows, ranked)


def common_prefixes(windows: np.ndarray, ranked: np.ndarray) -> np.ndarray:
    """Bytes that each string has in common with the one before in the order, LENGTH at most; eight at a time, then one."""
    common = np.zeros(len(ranked), np.int64)
    for i in range(1, len(ranked), 20_000):
        j = min(i + 20_000, len(ranked))
        rows = np.ascontiguousarray(windows[ranked[i - 1 : j]])
        words = rows.view("<u8")
        other = words[1:] != words[:-1]
        word = np.where(other.any(1), other.argmax(1), words.shape[1] - 1)
        at = np.arange(j - i)
        gap = (words[1:][at, word] ^ words[:-1][at, word])[:, None].view(np.uint8).reshape(-1, 8) != 0
        common[i:j] = np.where(gap.any(1), word * 8 + gap.argmax(1), LENGTH)
    return common


def _starts_of(texts: list[bytes], n: np.ndarray, unit: Unit) -> tuple[np.ndarray, ...]:
    """The runs' strings one after another, each with a unit of 0 behind it, and their starts. UTF-8 has no byte of 255, so all
    bytes go up by one and 0 is free."""
    room, end = n + unit.length, b"\xff" * unit.width
    data = np.frombuffer(b"".join(t + end for t in texts) + b"\xff" * LENGTH, np.uint8) + np.uint8(1)
    first = np.cumsum(room) - room
    return data, _ranges(first, n) * unit.width, np.repeat(np.arange(len(n)), n), _ranges(np.zeros(len(n), np.int64), n)


def by_place(data: np.ndarray, starts: np.ndarray, step: np.ndarray, key: int, most: int, unit: Unit) -> list[np.ndarray]:
    """Starts of one key's runs in slices of about so many, such that equal strings are in one: by where the key's gram stands
    in them."""
    raw, starts = data - np.uint8(1), starts // unit.width
    hit = np.nonzero(gram_hashes(raw if unit.width == 1 else raw.view(np.uint64), unit.gram) == np.uint64(key & 0xFFFFFFFFFFFFFFFF))[0]
    place = hit[np.searchsorted(hit, starts - step)] - starts
    order = np.argsort(place, kind="stable")
    begin = np.nonzero(np.append(True, place[order][1:] != place[order][:-1]))[0]
    ends, cuts = np.append(begin[1:], len(order)), [0]
    for b, e in zip(begin.tolist(), ends.tolist(), strict=True):
        if e - cuts[-1] > most and b > cuts[-1]:
            cuts.append(b)
    return np.split(order, cuts[1:])


def portions(batches: Iterator[pa.RecordBatch], most: int, room: int) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Whole parts of keys, as many as have so many starts and bytes in distinct runs (or one part of a key), the first run with
    each text, and each run's text by number. Batches are sorted by key and part."""

    def cut(parts: list[pa.RecordBatch]) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
        rows = pa.Table.from_batches(parts).combine_chunks().to_batches()[0]
        key, part, several, starts = (rows.column(c).to_numpy(zero_copy_only=False) for c in ("key", "part", "parts", "starts"))
        text = rows.column("text").dictionary_encode()
        kind = text.indices.to_numpy(zero_copy_only=False)
        begin = np.nonzero(np.append(True, (key[1:] != key[:-1]) | (part[1:] != part[:-1])))[0]
        ends = np.append(begin[1:], len(key))
        own = np.zeros(len(key), bool)  # of each part's runs with one text the first
        own[np.unique(np.repeat(np.arange(len(begin)), ends - begin) * len(text.dictionary) + kind, return_index=True)[1]] = True
        # runs of few starts have much text for each start, runs of words the most
        bytes_in = pc.binary_length(rows.column("text")).to_numpy(zero_copy_only=False)
        totals = [(np.append(0, np.cumsum(np.where(own, x, 0), dtype=np.int64)[ends - 1]), bound) for x, bound in ((starts, most), (bytes_in, room))]
        i = 0
        while i < len(begin):
            j = max(i + 1, int(min(np.searchsorted(x, x[i] + bound, "right") for x, bound in totals)) - 1)
            a, b = begin[i], ends[j - 1]
            if b - a > 1 or several[a] > 1:
                yield rows.slice(a, b - a), *np.unique(kind[a:b], return_index=True, return_inverse=True)[1:]
            i = j

    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        key, part = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("key", "part"))
        last = int(np.nonzero((key == key[-1]) & (part == part[-1]))[0][0])
        if held and (last or (held[0].column("key")[0].as_py(), held[0].column("part")[0].as_py()) != (key[0], part[0])):
            yield from cut([*held, batch.slice(0, last)])
            held = []
        elif last:
            yield from cut([batch.slice(0, last)])
        held.append(batch.slice(last))
    if held:
        yield from cut(held)


def repeated(found: DataFrame, unit: Unit = BYTES) -> DataFrame:
    """mark, first, last of runs of repeated starts (h1 null), and of split keys' strings: h1, h2, mark, first (null if
    already repeated within its part)."""
    names = ["mark", "first", "last", "h1", "h2"]

    def judge(rows: pa.RecordBatch, one: np.ndarray, kind: np.ndarray) -> Iterator[pa.RecordBatch]:
        # of runs with one text the first stands for all in the order, where their strings would be neighbours
        n = rows.column("starts").to_numpy(zero_copy_only=False).astype(np.int64)
        key, several = rows.column("key"), rows.column("parts").to_numpy(zero_copy_only=False)[one] > 1
        data, starts, row, step = _starts_of(rows.column("text").take(pa.array(one)).to_pylist(), n[one], unit)
        number = np.zeros(len(data), np.int64)
        number[starts] = np.arange(len(starts))
        marked = (np.bincount(kind, minlength=len(one)) > 1)[row]
        head = np.ones(len(starts), bool)  # of each class of equal strings one
        alone = len(starts) > SORTED and key[0].as_py() == key[len(key) - 1].as_py()
        for own in by_place(data, starts, step, key[0].as_py(), SORTED, unit) if alone else [slice(None)]:
            ranked, common = two_stage(data, np.sort(starts[own]))
            i, same = number[ranked], common >= LENGTH
            marked[i[same]] = True
            marked[i[:-1][same[1:]]] = True
            head[i[same]] = False
        # runs of marked starts of one text, for each row of the text
        ok = np.nonzero(marked)[0]
        gap = np.nonzero(np.append(True, (row[ok][1:] != row[ok][:-1]) | (np.diff(ok) != 1))[: len(ok)])[0]
        begin, end = ok[gap], ok[np.append(gap[1:], len(ok))[: len(gap)] - 1]
        many = np.bincount(row[begin], minlength=len(one))
        each = _ranges((np.cumsum(many) - many)[kind], many[kind])
        doc, first = (np.repeat(rows.column(c).to_numpy(zero_copy_only=False), many[kind]) for c in ("mark", "first"))
        if len(each):
            none = pa.nulls(len(each), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(doc), pa.array(first + step[begin][each]), pa.array(first + step[end][each]), none, none], names)
        own = np.nonzero(several[row] & head)[0]
        doc, first = (rows.column(c).to_numpy(zero_copy_only=False)[one][row] for c in ("mark", "first"))
        windows = sliding_window_view(data, LENGTH)
        for k in range(0, len(own), 20_000):
            i = own[k : k + 20_000]
            words = np.ascontiguousarray(windows[starts[i]]).view("<u8")
            h1, h2 = np.zeros(len(i), np.uint64), np.zeros(len(i), np.uint64)
            for w in range(words.shape[1]):
                h1, h2 = mix(h1 * _ODD + words[:, w]), mix(h2 + _ODD * (words[:, w] ^ np.uint64(w + 1)))
            gone, at = pa.array(marked[i]), pa.array(first[i] + step[i])
            nil = pa.scalar(None, pa.int64())
            yield pa.RecordBatch.from_arrays([pc.if_else(gone, nil, pa.array(doc[i])), pc.if_else(gone, nil, at), pc.if_else(gone, nil, at), pa.array(h1.view(np.int64)), pa.array(h2.view(np.int64))], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for found in portions(batches, SORTED, ROOM):
            yield from judge(*found)

    spark = found.sparkSession
    dealt = found.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "key", "part").sortWithinPartitions("key", "part")
    return dealt.mapInArrow(lean(run), "mark long, first long, last long, h1 long, h2 long")


def removed_spans(firsts: np.ndarray, ends: np.ndarray) -> list[tuple[int, int]]:
    """Maximal ranges covered by the given ones."""
    spans: list[tuple[int, int]] = []
    for a, b in sorted(zip(firsts.tolist(), ends.tolist(), strict=True)):
        if spans and a <= spans[-1][1]:
            spans[-1] = (spans[-1][0], max(spans[-1][1], b))
        else:
            spans.append((a, b))
    return spans


def word_places(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Where each word begins and ends."""
    data = np.frombuffer(raw, np.uint8)
    edge = np.diff(((data != 32) & ((data < 9) | (data > 13))).astype(np.int8), prepend=0, append=0)
    return np.nonzero(edge == 1)[0], np.nonzero(edge == -1)[0]


def _rest(raw: bytes, spans: list[tuple[int, int]]) -> bytes:
    at, kept = 0, []
    for a, b in spans:
        kept.append(raw[at:a])
        at = b
    return b"".join([*kept, raw[at:]])


def repeated_runs(docs: DataFrame, unit: Unit = BYTES) -> tuple[DataFrame, DataFrame]:
    """(doc_id, mark, n_bytes, sha, copy: whether other rows have the same text of a string's length or more), and (mark, runs:
    array<struct<first, last>> of repeated starts) for texts without copies. docs: doc_id, text."""
    base = materialize(describe(docs, unit), "runs")
    same = base.where(F.col("n_units") >= unit.length).groupBy("d1", "d2").agg(F.min("mark").alias("mark"), F.count("*").alias("copies"))
    same = materialize(same, "texts")
    alone = same.where("copies = 1").select("mark")
    # one row of each text; rows that repeat as a whole share a mark
    one = same.where("copies > 1").select("mark").join(base, "mark").dropDuplicates(["mark"]).select("mark", "keys", "firsts", "lasts")
    placed = base.join(alone, "mark").select("mark", "keys", "firsts", "lasts").unionByName(one)
    each = materialize(placed.select("mark", F.explode(F.arrays_zip("keys", "firsts", "lasts")).alias("r")).select("mark", F.col("r.keys").alias("key"), F.col("r.firsts").alias("first"), F.col("r.lasts").alias("last")), "keys")
    place = F.struct("mark", "first")
    twice = each.groupBy("key").agg(F.min(place).alias("__a"), F.max(place).alias("__b"), F.count("*").alias("n")).where("__a <> __b").select("key", F.ceil(F.when(F.col("n") > 2 * BLOCK, F.col("n") / BLOCK).otherwise(1)).cast("long").alias("parts"))
    # written, so that the join has plain exchanges on both sides and a key with many runs is read by many tasks
    twice = materialize(twice, "repeated-keys")
    met = materialize(each.join(twice, "key").select("mark", "key", "parts", "first", "last"), "met-runs")
    runs = materialize(met.groupBy("mark").agg(F.collect_list(F.struct("key", "parts", "first", "last")).alias("runs")), "key-runs")
    discard(each, twice, met)
    found = materialize(repeated(contexts(docs, runs, unit), unit), "repeated")
    far = found.where("h1 IS NOT NULL")
    again = far.groupBy("h1", "h2").agg(F.count("*").alias("n")).where("n > 1").select("h1", "h2")
    late = far.where("mark IS NOT NULL").join(again, ["h1", "h2"]).select("mark", "first", "last")
    marks = found.where("h1 IS NULL").select("mark", "first", "last").unionByName(late)
    marked = materialize(marks.groupBy("mark").agg(F.collect_list(F.struct("first", "last")).alias("runs")).join(alone, "mark", "left_semi"), "marks")
    copied = same.where("copies > 1").select(F.col("d1").alias("__1"), F.col("d2").alias("__2"), F.lit(True).alias("copy"))
    known = base.join(copied, (F.col("d1") == F.col("__1")) & (F.col("d2") == F.col("__2")) & (F.col("n_units") >= unit.length), "left")
    facts = materialize(known.select("doc_id", "mark", "n_bytes", "sha", F.coalesce("copy", F.lit(False)).alias("copy")), "facts")
    discard(base, same, runs, found)
    return facts, marked


def _covered(raw: bytes, runs: pa.ListScalar, unit: Unit) -> tuple[np.ndarray, np.ndarray]:
    """First byte and end of what each run of repeated starts covers; runs may be null."""
    if not runs.is_valid:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    first, last = (runs.values.field(k).to_numpy(zero_copy_only=False) for k in (0, 1))
    if unit.width == 1:
        return first, last + unit.length
    begins, stops = word_places(raw)
    return begins[first], stops[last + unit.length - 1]


def _spans(raw: bytes, runs: pa.ListScalar, words: pa.ListScalar | None = None) -> list[tuple[int, int]]:
    """Maximal ranges of bytes that runs of bytes, and of words, cover."""
    both = [_covered(raw, runs, BYTES), *([_covered(raw, words, WORDS)] if words is not None else [])]
    return removed_spans(*(np.concatenate(x) for x in zip(*both, strict=True)))


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string())
    for batch in batches:
        out = []
        for mark, text, *found in zip(*batch.columns, strict=True):
            raw = (text.as_py() or "").encode()
            spans = _spans(raw, *found)
            rest = _rest(raw, spans)
            out.append((mark.as_py(), len(raw) - len(rest), len(spans), hashlib.sha256(rest).hexdigest(), rest.decode("utf-8", "ignore")))
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*out, strict=True), kinds, strict=True)], ["mark", "n_removed", "n_spans", "kept_sha256", "kept_text"])


def _judged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string())
    for whole in batches:
        for batch in slices(whole, "text", SLICE):
            out = []
            for text, copy, gone, runs, words in zip(*batch.columns[1:], strict=True):
                text, everything = text.as_py(), copy.as_py()
                raw = (text or "").encode()
                spans = [(0, len(raw))] if everything else _spans(raw, runs)
                rest = _rest(raw, spans)
                both = [(0, len(raw))] if everything or gone.as_py() else _spans(raw, runs, words) if words.is_valid else spans
                left = _rest(raw, both).decode("utf-8", "ignore") if both else text
                out.append((len(raw), len(raw) - len(rest), len(spans), hashlib.sha256(rest).hexdigest(), len(both), left))
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(x, k) for x, k in zip(zip(*out, strict=True), kinds, strict=True)]], JUDGED)


def cut_texts(docs: DataFrame, marked: DataFrame) -> DataFrame:
    """mark, n_removed, n_spans, kept_sha256, kept_text of texts without copies that lose something. marked: mark, runs, and
    perhaps words (runs of words; either may be null)."""
    own = ["runs", "words"] if "words" in marked.columns else ["runs"]
    return with_text(docs, marked).select("mark", "text", *own).mapInArrow(lean(_cut), "mark long, n_removed long, n_spans long, kept_sha256 string, kept_text string")


def judged(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, and of what strings of 400 bytes remove: n_removed, n_spans, kept_sha256; n_passages and text as
    `deduplicated(docs, words=True)` leaves it, without what strings of 50 words cover too. docs: doc_id, text."""
    tables = [*repeated_runs(docs), *repeated_runs(docs, WORDS)]
    facts, found, more_facts, more = tables
    none, no, yes = F.lit(None).cast(found.schema["runs"].dataType), F.lit(False), F.lit(True)
    parts = [
        found.select("mark", "runs", none.alias("words"), no.alias("copy"), no.alias("gone")),
        more.select("mark", none.alias("runs"), F.col("runs").alias("words"), no.alias("copy"), no.alias("gone")),
        facts.where("copy").select("mark", none.alias("runs"), none.alias("words"), yes.alias("copy"), no.alias("gone")),
        more_facts.where("copy").select("mark", none.alias("runs"), none.alias("words"), no.alias("copy"), yes.alias("gone")),
    ]
    every = parts[0].unionByName(parts[1]).unionByName(parts[2]).unionByName(parts[3]).groupBy("mark")
    changed = materialize(every.agg(*[F.max(c).alias(c) for c in ("copy", "gone", "runs", "words")]), "changed")
    discard(*tables)
    rows = marked(docs).join(changed, "mark", "left").select("doc_id", "text", F.coalesce("copy", no).alias("copy"), F.coalesce("gone", no).alias("gone"), "runs", "words")
    return rows.mapInArrow(lean(_judged), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_passages long, text string")


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = judged(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", (F.col("n_removed") > 0).alias("has_repeats"), "n_passages", "text")


def deduplicated(docs: DataFrame, key: str = "doc_id", words: bool = False) -> DataFrame:
    """docs with repeated passages removed from text; all rows and columns stay. Bytes of a cut character go with it. words: what
    repeated strings of 50 words cover goes too."""
    named = docs.select(F.col(key).alias("doc_id"), "text")
    facts, found = repeated_runs(named)
    whole = facts.where("copy").select("mark")
    if words:
        facts, more = repeated_runs(named, WORDS)
        whole = whole.unionByName(facts.where("copy").select("mark"))
        found = materialize(found.join(more.withColumnRenamed("runs", "words"), "mark", "full"), "both-marks")
    lost = cut_texts(named, found).select("mark", "kept_text")
    copies = whole.select("mark", F.lit("").alias("kept_text"))
    free = next(n for n in (f"__mark{k}" for k in range(len(docs.columns) + 1)) if n not in docs.columns)
    new = free + "text"
    changed = lost.unionByName(copies).dropDuplicates(["mark"]).toDF(free, new)
    joined = docs.withColumn(free, mark_of(F.col(key), F.col("text"))).join(changed, free, "left")
    return joined.select(*[F.coalesce(F.col(new), F.col("text")).alias("text") if c == "text" else F.col(f"`{c}`") for c in docs.columns])
