"""Best-fit packing of tokenized documents, planned on the histogram of piece lengths.

Documents become ids by a public tokenizer and end with id 0; only those longer than a sequence are cut. The plan works
on counts: lengths go from long to short, each length fills the fullest open sequences that still take it, and all
documents of one length are alike. Documents then find their slots by their rank within their length.

The plan's size has a bound free of the data: a segment of it uses up a length or a group of equal sequences, and each of
at most `max_len` lengths adds three groups at most.

Defined cases: a null or blank text is the single id 0; repeated rows are packed each; an empty table gives an empty
result; texts of any length are tokenized whole; other columns are ignored.
"""

from __future__ import annotations

import functools
import heapq
import itertools
import json
import os
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .session import lean, materialize, table

MAX_LEN = 2048
END_ID = 0
#: Words whose ids a worker keeps.
KEPT_WORDS = 400_000
#: Characters of text handled at once.
SLICE_CHARS = 1_000_000
TOKEN_CHARS = 4_000_000
#: Fixed values of the vocabularies that are tokenized word by word: the pattern of their pieces, and their normalizers' kinds.
PIECE_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
NORMALIZERS = {"NFC", "Replace", "Lowercase"}
#: A letter and a mark behind it are always two pieces; an apostrophe may begin one with letters.
LETTER_MARK = r"(\p{L})([!-&(-/:-@\[-`{-~])"
#: Letters below this code point never compose with each other.
SIMPLE = "\u0500"
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def by_words(path: str) -> bool:
    """Whether the file's rules are those under which a text's ids are those of its words: lower case, pieces by
    PIECE_PATTERN, nothing across white space."""
    with open(path) as f:
        rules = json.load(f)
    norm, pre = (rules[k] or {} for k in ("normalizer", "pre_tokenizer"))
    parts = pre.get("pretokenizers", [pre])
    pattern = parts[0].get("pattern", {}).get("Regex")
    kinds = {x.get("type") for x in norm.get("normalizers", [norm])}
    plain = len(parts) == 2 and parts[1].get("type") == "ByteLevel" and not parts[1].get("add_prefix_space") and not parts[1].get("use_regex")
    return kinds == NORMALIZERS and pattern == PIECE_PATTERN and plain and rules["post_processor"] is None and rules["model"]["type"] == "BPE"


class WordTokenizer:
    """Ids of whole texts, tokenized word by word where the vocabulary's rules allow it, and ids of seen words kept, up to a
    bound. Texts that hold a special token, and all texts under other rules, are encoded whole."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        self.own = Tokenizer.from_file(path)
        self.fast = by_words(path)
        self.special = [x.content for x in self.own.get_added_tokens_decoder().values()]
        # letters as the model has them: lower case, bytes as characters
        self.letters: dict[int, str] = {}
        for c in map(chr, range(ord("a"), ord(SIMPLE))) if self.fast else ():
            pieces = self.own.pre_tokenizer.pre_tokenize_str(self.own.normalizer.normalize_str(c)) if c.isalpha() else []
            if len(pieces) == 1:
                self.letters[ord(c)] = pieces[0][0]
        self._forget()

    def _forget(self) -> None:
        self.seen: dict[str, int] = {}
        self.starts, self.lengths, self.flat = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, "<u4")

    def _new(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The number of each word's ids, and all ids one after another."""
        out: list[list[int]] = [[]] * len(words)
        rest = []
        tokenize, letters = self.own.model.tokenize, self.letters
        for i, w in enumerate(words):
            if w.isalpha() and max(w) < SIMPLE and (w.isascii() or all(ord(c) in letters for c in w)):
                out[i] = [t.id for t in tokenize(w if w.isascii() else w.translate(letters))]
            else:
                rest.append(i)
        for k in range(0, len(rest), 4096):
            part = [words[i] for i in rest[k : k + 4096]]
            found = self.own.encode(" ".join(part), add_special_tokens=False)
            # tokens belong to the word that their first character is in
            size = np.fromiter(map(len, part), np.int64, len(part)) + 1
            owner = np.searchsorted(np.cumsum(size) - size, np.array(found.offsets, np.int64).reshape(-1, 2)[:, 0], "right") - 1
            ends = np.cumsum(np.bincount(owner, minlength=len(part))).tolist()
            for i, a, b in zip(rest[k : k + 4096], [0, *ends], ends):
                out[i] = found.ids[a:b] if b - a else []
        n = np.fromiter(map(len, out), np.int64, len(out))
        return n, np.fromiter(itertools.chain.from_iterable(out), "<u4", int(n.sum()))

    def of_words(self, words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For distinct words: the start and number of each one's ids in the third array."""
        new = [w for w in words if w not in self.seen]
        if len(self.seen) + len(new) > KEPT_WORDS and self.seen:
            self._forget()
            new = words
        if new:
            n, ids = self._new(new)
            self.seen.update(zip(new, range(len(self.starts), len(self.starts) + len(new)), strict=True))
            self.starts = np.concatenate([self.starts, len(self.flat) + np.cumsum(n) - n])
            self.lengths, self.flat = np.concatenate([self.lengths, n]), np.concatenate([self.flat, ids])
        at = np.fromiter(map(self.seen.__getitem__, words), np.int64, len(words))
        return self.starts[at], self.lengths[at], self.flat

    def of_texts(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the texts one after another, and each text's number of them; END_ID ends each."""
        plain = plain_texts(texts)
        whole = np.full(len(plain), not self.fast)
        for x in self.special if self.fast else ():
            whole |= pc.match_substring(plain, x).to_numpy(zero_copy_only=False)
        if not whole.any():
            return self._by_words(plain)
        ids, per = self._by_words(pc.if_else(pa.array(whole), "", plain)) if self.fast else (np.zeros(0, "<u4"), np.zeros(len(plain), np.int64))
        ends = np.cumsum(per)
        parts = [ids[e - n : e] for e, n in zip(ends.tolist(), per.tolist(), strict=True)]
        for i in np.nonzero(whole)[0].tolist():
            parts[i] = np.array([*self.own.encode(plain[i].as_py(), add_special_tokens=False).ids, END_ID], "<u4")
        return np.concatenate(parts), np.array([len(x) for x in parts], np.int64)

    def _by_words(self, plain: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        plain = pc.ascii_lower(plain_texts(plain))  # as the vocabulary does
        split = pc.ascii_split_whitespace(pc.replace_substring_regex(plain, LETTER_MARK, r"\1 \2"))
        words = split.flatten().dictionary_encode()
        per_text = pc.list_value_length(split).to_numpy(zero_copy_only=False).astype(np.int64)
        codes = words.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        starts, lengths, flat = self.of_words(words.dictionary.to_pylist())
        # the end id follows each text as a word of its own
        ends = np.cumsum(per_text)
        starts, lengths, flat = np.append(starts, len(flat)), np.append(lengths, 1), np.append(flat, np.array([END_ID], "<u4"))
        codes = np.insert(codes, ends, len(starts) - 1)
        n = lengths[codes]
        before = np.cumsum(n) - n
        ids = flat[np.repeat(starts[codes] - before, n) + np.arange(n.sum())]
        per = np.add.reduceat(n, np.append(0, ends[:-1] + np.arange(1, len(ends)))) if len(ends) else np.zeros(0, np.int64)
        return ids, per


@functools.lru_cache(1)
def tokenizer_of(path: str) -> WordTokenizer:
    """One for all tasks of a worker."""
    return WordTokenizer(path)


def pieces(docs: DataFrame, tokenizer: str, max_len: int = MAX_LEN, keep_ids: bool = False) -> DataFrame:
    """A row a piece: doc_id, piece, start, length, ids_crc32, and ids if asked for."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = tokenizer_of(tokenizer)
        for whole in batches:
            for batch in slices(whole, "text", TOKEN_CHARS):
                ids, per = own.of_texts(batch.column("text"))
                n = np.maximum(1, -(-per // max_len))
                row = np.repeat(np.arange(len(per)), n)
                piece = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
                start = piece * max_len
                length = np.minimum(per[row] - start, max_len)
                at = (np.cumsum(per) - per)[row] + start
                raw = memoryview(ids.tobytes())
                crc = [zlib.crc32(raw[4 * a : 4 * (a + k)]) for a, k in zip(at.tolist(), length.tolist(), strict=True)]
                out = [batch.column("doc_id").take(pa.array(row)), pa.array(piece, pa.int32()), pa.array(start), pa.array(length), pa.array(crc, pa.int64())]
                names = ["doc_id", "piece", "start", "length", "ids_crc32"]
                if keep_ids:
                    out.append(pa.array([ids[a : a + k].astype(np.int32) for a, k in zip(at.tolist(), length.tolist(), strict=True)], pa.list_(pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(out, names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(lean(cut), PIECES + ", ids array<int>" * keep_ids)


def plain_texts(texts: pa.Array) -> pa.Array:
    """Strings with 64-bit offsets from 0 and no nulls. The copy matters: ascii_lower misreads offsets that begin elsewhere."""
    return pc.fill_null(texts.cast(pa.large_string()), "").take(pa.array(np.arange(len(texts))))


def slices(batch: pa.RecordBatch, text: str, chars: int = SLICE_CHARS) -> Iterator[pa.RecordBatch]:
    """Parts of a batch with about so many characters of text each; one row at least."""
    size = np.cumsum(pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy(zero_copy_only=False))
    at = 0
    while at < batch.num_rows:
        end = max(at + 1, int(np.searchsorted(size, (size[at - 1] if at else 0) + chars, "right")))
        yield batch.slice(at, end - at)
        at = end


def plan(histogram: dict[int, int], max_len: int = MAX_LEN) -> np.ndarray:
    """Best fit over counts. Rows: length, first rank, ranks, first sequence, slots in each sequence, offset of the first."""
    rows, sequences = [], 0
    room: dict[int, list[tuple[int, int]]] = {}  # space left -> groups (first sequence, sequences)
    spaces: list[int] = []
    for length in sorted(histogram, reverse=True):
        left, rank = histogram[length], 0
        passed: list[int] = []
        spaces.sort()
        heapq.heapify(spaces)
        while left:
            while spaces and (not room.get(spaces[0]) or spaces[0] < length):
                x = heapq.heappop(spaces)
                if not room.get(x):
                    room.pop(x, None)
                else:
                    passed.append(x)
            if spaces:
                space = spaces[0]
                first, count = room[space].pop()
            else:
                space, first, count = max_len, sequences, -(-left // (max_len // length))
                sequences += count
            slots = space // length
            whole = min(count, left // slots)
            for n, k in ((whole, slots), (1 if whole < count and left - whole * slots else 0, left - whole * slots)):
                if not n:
                    continue
                k = min(k, slots)
                rows.append((length, rank, n * k, first, k, max_len - space))
                rank, left = rank + n * k, left - n * k
                if (rest := space - k * length) > 0:
                    if rest not in room:
                        room[rest] = []
                        heapq.heappush(spaces, rest)
                    room[rest].append((first, n))
                first, count = first + n, count - n
            if count:
                room.setdefault(space, []).append((first, count))
        spaces = list(dict.fromkeys(spaces + passed + list(room)))
        # spaces too small for the next, shorter length come back: they may take it
    return np.array(rows, np.int64).reshape(-1, 6)


def ranked(found: DataFrame) -> DataFrame:
    """found with rank: from 0 within each length. Lengths are dealt over about the square root of their rows' number of
    groups, so that a length that many pieces share is ranked by many tasks."""
    counts = found.groupBy("length").agg(F.count("*").alias("__n"))
    groups = materialize(counts.select("length", F.ceil(F.sqrt("__n")).alias("__groups")), "lengths")
    dealt = found.join(groups, "length").withColumn("__g", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.col("__groups")))
    sizes = dealt.groupBy("length", "__g").agg(F.count("*").alias("__n"))
    before = sizes.select("length", "__g", (F.sum("__n").over(W.partitionBy("length").orderBy("__g")) - F.col("__n")).alias("__before"))
    own = F.row_number().over(W.partitionBy("length", "__g").orderBy("doc_id", "piece", "ids_crc32"))
    return dealt.withColumn("__own", own).join(before, ["length", "__g"]).withColumn("rank", F.col("__before") + F.col("__own") - 1).drop("__g", "__groups", "__own", "__before")


def place(found: DataFrame, max_len: int = MAX_LEN) -> DataFrame:
    """Pieces with sequence_id and offset. found: doc_id, piece, length, ids_crc32 and others."""
    histogram = {r["length"]: r["n"] for r in found.groupBy("length").agg(F.count("*").alias("n")).collect()}  # max_len rows at most
    steps = plan(histogram, max_len)
    order = np.lexsort((steps[:, 1], steps[:, 0]))
    steps = steps[order]
    key = steps[:, 0] * (1 << 48) + steps[:, 1]

    def take(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, rank = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("length", "rank"))
            s = steps[np.searchsorted(key, length * (1 << 48) + rank, "right") - 1]
            t = rank - s[:, 1]
            kept = [c for c in batch.schema.names if c != "rank"]
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in kept), pa.array(s[:, 3] + t // s[:, 4]), pa.array(s[:, 5] + t % s[:, 4] * length)], [*kept, "sequence_id", "offset"]
            )

    with_rank = ranked(found)
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in with_rank.schema if f.name != "rank")
    return with_rank.mapInArrow(lean(take), f"{fields}, sequence_id long, offset long")


def pack(docs: DataFrame, tokenizer: str, max_len: int = MAX_LEN) -> DataFrame:
    return place(materialize(pieces(docs, tokenizer, max_len), "pieces"), max_len)


def default_tokenizer() -> str:
    from paretoscope import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return pack(docs, default_tokenizer()).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
