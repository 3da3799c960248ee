"""Exact n-gram Jaccard self-join by signature trees, and the components of its links.

A document's set holds its distinct shingles of five words, as 64-bit hashes. The join is exact for similarity of at least
`NUM / DEN`. Its stages, none of which gathers pairs of a group of copies:

1. One pass over the texts gives each document its set's size, a 128-bit fingerprint of the set and a bitmap of two to four
   bits a shingle, and counts shingles that repeat. Equal sets are one class from here on.
2. Blocks. Two similar sets share one of the first n - ceil(s n) + 1 shingles of each in any common order, whatever it is.
   The order puts shingles that many documents have last, so that blocks stay small: those of a list of fixed size, by their
   counts over all texts; the rest go by hash. The classes that share such a shingle make a block. Near copies share most of
   their first shingles, so blocks of the same classes are one block.
3. Signature trees over each block: leaves are classes in the order of size, nodes hold the OR of bitmaps, the range of
   sizes, the most shingles lost to shared bits and the range of components. A dual traversal from the roots drops node
   pairs whose largest possible overlap is too small. Classes that stay in pairs make clusters: every link lies within one.
4. Every class of a cluster sends its set once. Trees again, over the sets' bitmaps: the pairs that the traversal leaves are
   verified on whole sets, but for those within one component by then. Only an edge to its component's root leaves a task.
5. Components of these edges are labelled over all tasks.

`spanned` runs 3 and 4 alike. A group of more than `BLOCK` classes or `TOKENS` shingles is split into parts, which unite by
themselves and with the group's first class. Where that leaves several components, parts of the largest one meet only the
others' parts, and these meet each other, so nothing is lost and no task grows with a group.

Defined cases: null, empty and blank texts have an empty set and are linked with nothing, each a component of its own; fewer
than five words are one shingle; repeated rows are equal documents; rows without an id link like others, and a component of
such rows alone has no id; an empty table gives an empty result; texts of any length
are taken whole; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .packing import plain_texts, slices
from .session import discard, lean, materialize, table

SHINGLE = 5
NUM, DEN = 80, 100
#: Least bits of a bitmap.
LEAST_BITS = 512
#: Shingles put last in the order: at most so many (a fixed size), by counts of those that repeat within so many shingles.
COMMON, COUNTED = 400_000, 2_000_000
#: Classes and shingles in one part of a group, children of a tree's node.
BLOCK, TOKENS, FAN = 2048, 4_000_000, 8
#: Rows and shingles of whole groups that a task handles at once; node pairs opened at once, words of bitmaps compared at once.
ROWS, HELD, OPENED, COMPARED = 50_000, 2_000_000, 1 << 12, 1 << 20
#: Classes of the largest block that is compared with others; members in a row; sets a task remembers; rows made at once.
RUN, MEMBERS, REMEMBERED, HELD_ROWS = 1 << 20, 4096, 1 << 20, 100_000
#: Characters of text handled at once.
SLICE = 500_000
#: Bits of the filter for documents whose sets are fetched; a fixed size.
FILTER_BITS = 1 << 22
_M1, _M2, _M3 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), np.uint64(0x9E3779B97F4A7C15)


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    h = h ^ (h >> np.uint64(30))
    h = h * _M1
    h = h ^ (h >> np.uint64(27))
    h = h * _M2
    return h ^ (h >> np.uint64(31))


def word_hashes(words: pa.Array) -> np.ndarray:
    """64-bit hashes of distinct words from their bytes, all words at once, eight bytes a step."""
    raw = words.cast(pa.large_binary())
    size = pc.binary_length(raw).to_numpy(zero_copy_only=False).astype(np.int64)
    if not len(size):
        return np.zeros(0, np.uint64)
    start = np.frombuffer(raw.buffers()[1], np.int64)[raw.offset : raw.offset + len(size)]
    data = (raw.buffers()[2] or pa.py_buffer(b"")).slice(int(start[0]), int(size.sum())).to_pybytes() + bytes(8)
    start = start - start[0]
    # eight bytes from each place on
    data = np.ndarray(len(data) - 7, "<u8", data, strides=(1,))
    h = mix(size.astype(np.uint64) + _M3)
    todo = np.arange(len(size))
    at = 0
    while len(todo := todo[size[todo] > at]):
        piece = data[start[todo] + at]
        left = np.minimum(size[todo] - at, 8).astype(np.uint64)
        piece &= np.where(left >= 8, np.uint64(0xFFFFFFFFFFFFFFFF), (np.uint64(1) << (left % np.uint64(8) * np.uint64(8))) - np.uint64(1))
        h[todo] = mix(h[todo] * _M3 ^ piece)
        at += 8
    return h


def hashed_words(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of the words of all plain texts one after another, each word's text, and each text's number of words."""
    split = pc.ascii_split_whitespace(texts)
    flat = split.flatten()
    row = np.repeat(np.arange(len(texts)), pc.list_value_length(split).to_numpy(zero_copy_only=False))
    real = pc.not_equal(pc.binary_length(flat), 0).to_numpy(zero_copy_only=False)
    words = flat.dictionary_encode()
    h = word_hashes(words.dictionary)[words.indices.to_numpy(zero_copy_only=False)][real] if len(flat) else np.zeros(0, np.uint64)
    row = row[real]
    return h, row, np.bincount(row, minlength=len(texts))


def shingle_sets(texts: pa.Array, width: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of all texts one after another, and each text's number of them."""
    h, row, n = hashed_words(pc.ascii_lower(plain_texts(texts)))
    if not len(h):
        return h, n
    # shingles start at each word with width - 1 words of its text after it; short texts have one of all their words
    first = np.cumsum(n) - n
    place = np.arange(len(h)) - first[row]
    span = np.minimum(n, width)[row]
    starts = np.nonzero(place + span <= n[row])[0]
    full = span[starts]
    out = full.astype(np.uint64)
    for j in range(width):
        use = full > j
        out[use] = out[use] * _M3 + h[starts[use] + j]
    out = mix(out)
    owner = row[starts]
    order = np.lexsort((out, owner))
    out, owner = out[order], owner[order]
    new = np.append(True, (out[1:] != out[:-1]) | (owner[1:] != owner[:-1]))
    return out[new], np.bincount(owner[new], minlength=len(texts))


def prefix_length(n: np.ndarray, num: int = NUM, den: int = DEN) -> np.ndarray:
    return np.where(n > 0, n - -(-num * n // den) + 1, 0)


def _ranges(start: np.ndarray, n: np.ndarray) -> np.ndarray:
    """start[0], start[0] + 1, ... for n[0] values, and so on."""
    return np.repeat(start - (np.cumsum(n) - n), n) + np.arange(n.sum())


def widths(n: np.ndarray) -> np.ndarray:
    """Bits of the bitmaps of sets of n shingles: a power of two, twice as many at least."""
    return np.maximum(LEAST_BITS, 1 << np.ceil(np.log2(2.0 * np.maximum(n, 1))).astype(np.int64))


def bitmaps(tokens: np.ndarray, n: np.ndarray) -> list[bytes]:
    """The bitmap of each set. Halves of a bitmap ORed are the bitmap of half the bits."""
    bits, first = widths(n), np.cumsum(n) - n
    spot = (mix(tokens ^ _M3) & np.repeat(bits - 1, n).astype(np.uint64)).astype(np.int64)
    out: list[bytes] = [b""] * len(n)
    for w in np.unique(bits).tolist():
        own = np.nonzero(bits == w)[0]
        for k in range(0, len(own), step := max(1, (1 << 24) // w)):
            part = own[k : k + step]
            flags = np.zeros((len(part), w), bool)
            flags[np.repeat(np.arange(len(part)), n[part]), spot[_ranges(first[part], n[part])]] = True
            raw = np.packbits(flags, axis=1, bitorder="little").tobytes()
            for i, row in enumerate(part.tolist()):
                out[row] = raw[i * w // 8 : (i + 1) * w // 8]
    return out


def _lists(values: np.ndarray, n: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(n)), pa.int32()), pa.array(values.view(np.int64)))


def fingerprints(tokens: np.ndarray, n: np.ndarray, salt: int) -> np.ndarray:
    """64 bits of each set; 0 for an empty one."""
    out = np.zeros(len(n), np.uint64)
    if len(tokens):
        out[n > 0] = np.add.reduceat(mix(tokens + np.uint64(salt)), (np.cumsum(n) - n)[n > 0])
    return out


DESCRIBED = "doc_id long, mark long, n long, fp long, fp2 long, wide binary, tokens array<long>, times array<long>"


def mark_of(key: Column, text: Column) -> Column:
    """A name for a row: a hash of its id and text, so that rows without an id or with a common one have their own."""
    return F.xxhash64(key.cast("long"), text)


def marked(docs: DataFrame) -> DataFrame:
    """doc_id, mark, text."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), mark_of(F.col("doc_id"), F.col("text")).alias("mark"), "text")


def describe(docs: DataFrame) -> DataFrame:
    """doc_id, mark, n, fp, fp2, wide: the set's size, fingerprint and bitmap. Rows with tokens instead hold shingles that
    repeat within COUNTED shingles of a task, and how often."""
    names = ["doc_id", "mark", "n", "fp", "fp2", "wide", "tokens", "times"]

    def counted(parts: list[np.ndarray]) -> pa.RecordBatch:
        tokens, times = np.unique(np.concatenate(parts), return_counts=True)
        many = times > 1
        one = np.array([many.sum()])
        nothing = [pa.nulls(1, k) for k in (*[pa.int64()] * 5, pa.binary())]
        return pa.RecordBatch.from_arrays([*nothing, _lists(tokens[many], one), _lists(times[many], one)], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for whole in batches:
            for batch in slices(whole, "text", SLICE):
                tokens, n = shingle_sets(batch.column("text"))
                none = pa.nulls(len(n), pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("mark"), pa.array(n, pa.int64()), *(pa.array(fingerprints(tokens, n, k).view(np.int64)) for k in (1, 2)), pa.array(bitmaps(tokens, n), pa.binary()), none, none], names)
                held, size = [*held, tokens], size + len(tokens)
                if size >= COUNTED:
                    yield counted(held)
                    held, size = [], 0
        if held:
            yield counted(held)

    return marked(docs).mapInArrow(lean(run), DESCRIBED)


def block_tokens(docs: DataFrame, common: np.ndarray) -> DataFrame:
    """token, fp: the first shingles of each class in the order that has the common ones last (rarest first). A task leaves
    out copies of sets that it remembers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = np.sort(common["token"])
        rank = np.argsort(np.argsort(-common["n"].astype(np.int64), kind="stable"), kind="stable")[np.argsort(common["token"])]
        seen: set[int] = set()
        for whole in batches:
            for batch in slices(whole, "text", SLICE):
                tokens, n = shingle_sets(batch.column("text"))
                fp, first = fingerprints(tokens, n, 1), np.cumsum(n) - n
                new = np.zeros(len(n), bool)
                for i, x in enumerate(fp.tolist()):
                    if n[i] and x not in seen:
                        new[i] = True
                        seen.add(x)
                if len(seen) > REMEMBERED:
                    seen = set()
                if not new.any():
                    continue
                tokens, fp, n = tokens[_ranges(first[new], n[new])], fp[new], n[new]
                row, first = np.repeat(np.arange(len(n)), n), np.cumsum(n) - n
                late = np.zeros(len(tokens), np.int64)
                if len(keys):
                    at = np.minimum(np.searchsorted(keys, tokens), len(keys) - 1)
                    late = np.where(keys[at] == tokens, len(keys) - rank[at], 0)
                # tokens are in hash order already: move the common ones of each row behind, rarest first
                order = np.lexsort((late, row)) if late.any() else np.arange(len(tokens))
                picked = order[_ranges(first, prefix_length(n))]
                yield pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)) for x in (tokens[picked], fp[row[picked]])], ["token", "fp"])

    return docs.select("text").mapInArrow(lean(run), "token long, fp long")


def block_rows(g: np.ndarray, g2: np.ndarray, fp: np.ndarray, size: np.ndarray, after: int, members: int) -> pa.RecordBatch:
    """Blocks with their classes, in rows of at most so many members, numbered from after on."""
    begin, n = np.cumsum(size) - size, -(-size // members)
    of, chunk = np.repeat(np.arange(len(size)), n), _ranges(np.zeros(len(size), np.int64), n)
    left = np.minimum(size[of] - chunk * members, members)
    lists = _lists(fp[_ranges(begin[of] + chunk * members, left)], left)
    return pa.RecordBatch.from_arrays([pa.array(g[of].view(np.int64)), pa.array(g2[of].view(np.int64)), pa.array(chunk + after), lists], ["g", "g2", "chunk", "members"])


def block_runs(batches: Iterator[pa.RecordBatch], run: int = RUN, held: int = HELD_ROWS, members: int = MEMBERS) -> Iterator[pa.RecordBatch]:
    """g, g2, chunk, members of the blocks of two classes or more, from rows sorted by token and fp.

    A block's name is a hash of its classes. One of more than run rows goes by its token instead, in pieces, so that a task
    holds no more; it isn't compared with others then."""

    def made(token: np.ndarray, fp: np.ndarray) -> Iterator[pa.RecordBatch]:
        once = np.append(True, (token[1:] != token[:-1]) | (fp[1:] != fp[:-1]))
        token, fp = token[once], fp[once].view(np.uint64)
        begin = np.nonzero(np.append(True, token[1:] != token[:-1]))[0]
        size = np.diff(np.append(begin, len(token)))
        begin, size = begin[size > 1], size[size > 1]
        if len(begin):
            fp, begin = fp[_ranges(begin, size)], np.cumsum(size) - size
            yield block_rows(*(np.add.reduceat(mix(mix(fp) + np.uint64(k)), begin) for k in (3, 4)), fp, size, 0, members)

    def large(token: np.ndarray, fp: np.ndarray, after: int) -> Iterator[pa.RecordBatch]:
        own, g = np.unique(fp).view(np.uint64), token[:1].view(np.uint64)
        yield block_rows(mix(g), g, own, np.array([len(own)]), after, members)

    token, fp, hot, after = np.zeros(0, np.int64), np.zeros(0, np.int64), None, 0
    for batch in batches:
        token, fp = (np.concatenate([x, batch.column(k).to_numpy(zero_copy_only=False)]) for x, k in ((token, "token"), (fp, "fp")))
        if not len(token):
            continue
        if token[0] != hot:
            hot, after = None, 0
        elif token[-1] != hot:  # the large run ends here
            end = int(np.searchsorted(token, hot, "right"))
            yield from large(token[:end], fp[:end], after)
            token, fp, hot, after = token[end:], fp[end:], None, 0
        last = int(np.searchsorted(token, token[-1]))
        if last and len(token) > held:
            yield from made(token[:last], fp[:last])
            token, fp, last = token[last:], fp[last:], 0
        if not last and len(token) > run:
            yield from large(token, fp, after)
            hot, after, token, fp = token[0], after + len(token), token[:0], fp[:0]
    if len(token):
        yield from large(token, fp, after) if token[0] == hot else made(token, fp)


def blocks(placed: DataFrame) -> DataFrame:
    """g, fp: the distinct blocks of two classes or more, from token and fp."""
    dealt = placed.repartition(partitions(placed), "token").sortWithinPartitions("token", "fp")
    found = dealt.mapInArrow(lean(block_runs), "g long, g2 long, chunk long, members array<long>").dropDuplicates(["g", "g2", "chunk"])
    return found.select("g", F.explode("members").alias("fp"))


def partitions(df: DataFrame) -> int:
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def sets_of(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """g, fp, n and set (bytes of sorted hashes) of one row of each wanted class. wanted: mark, g, fp.

    A filter of fixed size, gathered from all wanted marks, keeps most other texts from being shuffled."""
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

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text", SLICE):
                tokens, n = shingle_sets(batch.column("text"))
                # a row whose mark is another's by chance has another fingerprint
                true = pa.array(fingerprints(tokens, n, 1).view(np.int64) == batch.column("fp").to_numpy(zero_copy_only=False))
                own = [tokens[e - k : e].tobytes() for e, k in zip(np.cumsum(n).tolist(), n.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column("g"), batch.column("fp"), pa.array(n, pa.int64()), pa.array(own, pa.binary())], ["g", "fp", "n", "set"]).filter(true)

    near = marked(docs).select("mark", "text").mapInArrow(lean(some), "mark long, text string")
    # shuffled even if wanted is small: a broadcast would put both functions in one stage, with two workers a task
    return near.join(wanted.select("mark", "g", "fp").hint("merge"), "mark").select("g", "fp", "text").mapInArrow(lean(run), "g long, fp long, n long, set binary")


def components(links: DataFrame) -> DataFrame:
    """node, label: the smallest node reachable by links (a, b). Alternates hooking to the smallest neighbour, of a node and
    of the node that its label names, and pointer jumping until no label changes; every round is a table in the shared
    folder. Labels only fall, so the rounds end by themselves, and hooking named nodes keeps them few on long chains."""
    both = materialize(links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "edges")
    label = materialize(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("label")).select(F.col("a").alias("node"), "label"), "label")
    changed = True
    while changed:
        near = both.join(label.select(F.col("node").alias("b"), "label"), "b").groupBy("a").agg(F.min("label").alias("near"))
        own = label.join(near.withColumnRenamed("a", "node"), "node").select("node", F.col("label").alias("was"), F.least("label", "near").alias("now"))
        own = materialize(own, "near")
        named = own.groupBy("was").agg(F.min("now").alias("low")).withColumnRenamed("was", "node")
        hooked = materialize(own.join(named, "node", "left").select("node", "was", F.least("now", "low").alias("now")), "hook")
        up = hooked.select(F.col("node").alias("now"), F.col("now").alias("up"))
        new = materialize(hooked.join(up, "now").select("node", "was", F.least("now", "up").alias("label")), "label")
        changed = bool(new.where("label <> was").head(1))
        discard(label, own, hooked)
        label = new
    discard(both)
    return label.select("node", "label")


class Forest:
    """Signature trees over many groups of rows, all of one bitmap width: nodes never span groups, and every tree has the
    same height. A node holds the OR of bitmaps, the range of sizes, the most shingles lost to shared bits, and the range of
    components."""

    def __init__(self, words: np.ndarray, group: np.ndarray, n: np.ndarray, comp: np.ndarray, height: int):
        self.order = np.lexsort((words[:, 0], n, group))
        words, n, comp, group = words[self.order], n[self.order], comp[self.order], group[self.order]
        lost = n - np.bitwise_count(words).sum(1).astype(np.int64)
        self.levels = [(words, n, n, lost, comp, comp)]
        self.children: list[tuple[np.ndarray, np.ndarray]] = []
        for _ in range(height):
            words, low, high, lost, least, most = self.levels[-1]
            begin = np.nonzero(np.append(True, group[1:] != group[:-1]))[0]
            size = np.diff(np.append(begin, len(group)))
            at = np.nonzero((np.arange(len(group)) - np.repeat(begin, size)) % FAN == 0)[0]
            self.children.append((at, np.diff(np.append(at, len(group)))))
            joined = zip((np.bitwise_or, np.minimum, np.maximum, np.maximum, np.minimum, np.maximum), self.levels[-1], strict=True)
            self.levels.append(tuple(f.reduceat(x, at) for f, x in joined))
            group = group[at]
        self.roots = group


def height_of(sizes: np.ndarray) -> int:
    """Levels above the leaves until the largest of so many rows has one root."""
    left, height = int(sizes.max()), 0
    while left > 1:
        left, height = -(-left // FAN), height + 1
    return height


def possible(a: tuple, i: np.ndarray, b: tuple, j: np.ndarray, num: int = NUM, den: int = DEN) -> np.ndarray:
    """Which node pairs (i of level a, j of level b) may hold a link of two components."""
    least = np.maximum(a[1][i], b[1][j])
    keep = den * np.minimum(a[2][i], b[2][j]) >= num * least
    keep &= (a[4][i] != a[5][i]) | (b[4][j] != b[5][j]) | (a[4][i] != b[4][j])
    at = np.nonzero(keep)[0]
    shared = np.zeros(len(at), np.int64)
    for k in range(0, len(at), step := max(1, COMPARED // a[0].shape[1])):
        part = at[k : k + step]
        shared[k : k + step] = np.bitwise_count(a[0][i[part]] & b[0][j[part]]).sum(1)
    # every shared shingle sets a common bit; shingles beyond those are lost to bits of their own set
    i, j = i[at], j[at]
    overlap = np.minimum(shared + np.minimum(a[3][i], b[3][j]), np.minimum(a[2][i], b[2][j]))
    keep[at] = (num + den) * overlap >= num * (a[1][i] + b[1][j])
    return keep


def traverse(left: Forest, right: Forest, i: np.ndarray, j: np.ndarray, same: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Row pairs that the dual traversal of the trees i of left and j of right can't rule out. same: each tree with itself."""
    top = len(left.levels) - 1
    todo = [(top, i[k : k + OPENED], j[k : k + OPENED]) for k in range(0, len(i), OPENED)]
    while todo:
        level, i, j = todo.pop()
        if same:
            once = (i <= j) if level else (i < j)
            i, j = i[once], j[once]
        keep = possible(left.levels[level], i, right.levels[level], j)
        i, j = i[keep], j[keep]
        if not level:
            if len(i):
                yield left.order[i], right.order[j]
            continue
        (at_i, n_i), (at_j, n_j) = left.children[level - 1], right.children[level - 1]
        for k in range(0, len(i), OPENED):
            p, q = i[k : k + OPENED], j[k : k + OPENED]
            n = n_i[p] * n_j[q]
            step = _ranges(np.zeros(len(n), np.int64), n)
            wide = np.repeat(n_j[q], n)
            todo.append((level - 1, np.repeat(at_i[p], n) + step // wide, np.repeat(at_j[q], n) + step % wide))


def candidates(maps: list, group: np.ndarray, side: np.ndarray, n: np.ndarray, comp: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Row pairs of one group that trees can't rule out. side: 0 for rows that meet all others of their group, else rows meet
    only those of another side.

    Sizes of similar sets are so near that the widths of their bitmaps are equal or neighbours; the wider one is folded."""
    bits, tree = widths(n), group * 4 + side
    height = height_of(np.unique(tree, return_counts=True)[1])
    narrow: Forest | None = None
    for w in np.unique(bits).tolist():
        own = np.nonzero(bits == w)[0]
        words = np.frombuffer(b"".join(maps[i] for i in own.tolist()), np.uint64).reshape(len(own), -1)
        forest = Forest(words, tree[own], n[own], comp[own], height)
        forest.order = own[forest.order]
        inner = np.nonzero(forest.roots % 4 == 0)[0]
        yield from traverse(forest, forest, inner, inner, True)
        yield from traverse(forest, forest, *met(forest, forest, True), False)
        if narrow and (w := w // 2) == widths(n[narrow.order[:1]])[0]:
            half = words.shape[1] // 2
            folded = Forest(words[:, :half] | words[:, half:], tree[own], n[own], comp[own], height)
            folded.order = own[folded.order]
            yield from traverse(folded, narrow, *met(folded, narrow, False), False)
        narrow = forest


def met(left: Forest, right: Forest, one: bool) -> tuple[np.ndarray, np.ndarray]:
    """Trees of one group that meet: of different sides, and where left isn't right also those of side 0."""
    i, j = [], []
    for a, b in ((1, 2),) if one else ((0, 0), (1, 2), (2, 1)):
        x, y = np.nonzero(left.roots % 4 == a)[0], np.nonzero(right.roots % 4 == b)[0]
        _, p, q = np.intersect1d(left.roots[x] // 4, right.roots[y] // 4, assume_unique=True, return_indices=True)
        i.append(x[p])
        j.append(y[q])
    return np.concatenate(i), np.concatenate(j)


def joined_labels(label: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Labels (each the smallest row of its component) once rows i and j are one component."""
    while True:
        a, b = label[i], label[j]
        apart = a != b
        if not apart.any():
            return label
        i, j, a, b = i[apart], j[apart], a[apart], b[apart]
        np.minimum.at(label, np.maximum(a, b), np.minimum(a, b))
        while (label[label] != label).any():
            label = label[label]


class Sets:
    """Whole sets of some rows, as numbers of the shingles among them."""

    def __init__(self, raw: list, n: np.ndarray):
        tokens = np.frombuffer(b"".join(raw), np.uint64)
        distinct, self.number = np.unique(tokens, return_inverse=True)
        self.n, self.first, self.flag = n, np.cumsum(n) - n, np.zeros(len(distinct), bool)

    def linked(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Which of the row pairs are similar enough."""
        good = np.zeros(len(i), bool)
        by = np.argsort(i, kind="stable")
        cuts = np.nonzero(np.append(True, i[by][1:] != i[by][:-1]))[0]
        for at in np.split(by, cuts[1:]):
            row, others = int(i[at[0]]), j[at]
            mine = self.number[self.first[row] : self.first[row] + self.n[row]]
            self.flag[mine] = True
            n = self.n[others]
            shared = np.add.reduceat(self.flag[self.number[_ranges(self.first[others], n)]].astype(np.int64), np.cumsum(n) - n)
            self.flag[mine] = False
            good[at] = DEN * shared >= NUM * (self.n[row] + n - shared)
        return good


def united(sets: Sets, label: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Labels once the similar ones of the candidate pairs are joined. Each component tries few of its pairs at first and more
    each time, so that pairs within a component that is found early are never verified."""
    tries = 1
    while True:
        apart = label[i] != label[j]
        i, j = i[apart], j[apart]
        if not len(i):
            return label
        by = np.argsort(label[i], kind="stable")
        own = label[i][by]
        begin = np.nonzero(np.append(True, own[1:] != own[:-1]))[0]
        now = np.zeros(len(i), bool)
        now[by[np.arange(len(i)) - np.repeat(begin, np.diff(np.append(begin, len(own)))) < tries]] = True
        good = sets.linked(i[now], j[now])
        label = joined_labels(label, i[now][good], j[now][good])
        i, j, tries = i[~now], j[~now], tries * 4


def whole_groups(batches: Iterator[pa.RecordBatch], keys: tuple[str, ...], weight: str) -> Iterator[tuple[pa.RecordBatch, np.ndarray]]:
    """Batches of about ROWS rows, or of HELD in the sum of a column, that end where a group of equal keys ends, and where
    their groups begin."""

    def begins(batch: pa.RecordBatch) -> np.ndarray:
        cols = [batch.column(k).to_numpy(zero_copy_only=False) for k in keys]
        return np.append(0, np.nonzero(np.any([c[1:] != c[:-1] for c in cols], axis=0))[0] + 1)

    held: list[pa.RecordBatch] = []
    rows = size = 0
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        rows, size = rows + batch.num_rows, size + pc.sum(batch.column(weight)).as_py()
        if rows >= ROWS or size >= HELD:
            whole = _joined(held)
            at = begins(whole)
            if at[-1]:
                yield whole.slice(0, int(at[-1])), at[:-1]
            held = [whole.slice(int(at[-1]))]
            rows, size = held[0].num_rows, pc.sum(held[0].column(weight)).as_py()
    if held:
        whole = _joined(held)
        yield whole, begins(whole)


def groups(batches: Iterator[pa.RecordBatch], keys: tuple[str, ...]) -> Iterator[pa.RecordBatch]:
    """Runs of rows with equal keys from sorted batches; a run may span batches."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        cols = [batch.column(k).to_numpy(zero_copy_only=False) for k in keys]
        if held and any(held[-1].column(k)[held[-1].num_rows - 1].as_py() != c[0] for k, c in zip(keys, cols, strict=True)):
            yield _joined(held)
            held = []
        ends = np.nonzero(np.any([c[1:] != c[:-1] for c in cols], axis=0))[0] + 1
        at = 0
        for e in ends.tolist():
            held.append(batch.slice(at, e - at))
            yield _joined(held)
            held, at = [], e
        held.append(batch.slice(at))
    if held:
        yield _joined(held)


def _joined(parts: list[pa.RecordBatch]) -> pa.RecordBatch:
    return parts[0] if len(parts) == 1 else pa.Table.from_batches(parts).combine_chunks().to_batches()[0]


def tree_links(dealt: DataFrame) -> DataFrame:
    """a, b: edges that span, in each group of rows, the components of candidate pairs of rows with bitmaps (wide), or of
    verified pairs of rows with sets. dealt: g, part_a, part_b, part, fp, comp, n, and wide or set."""
    verify = "set" in dealt.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, begin in whole_groups(batches, ("g", "part_a", "part_b"), "n"):
            one, two, part, fp, comp, n = (rows.column(c).to_numpy(zero_copy_only=False) for c in ("part_a", "part_b", "part", "fp", "comp", "n"))
            group = np.repeat(np.arange(len(begin)), np.diff(np.append(begin, len(fp))))
            side = np.where(one == two, 0, np.where(part == one, 1, 2))
            payload = [x.as_buffer() for x in rows.column("set" if verify else "wide")]
            sets = Sets(payload, n) if verify else None
            maps = bitmaps(np.frombuffer(b"".join(payload), np.uint64), n) if verify else payload
            # rows of one group and component are joined from the start
            label = joined_labels(np.arange(len(fp)), *same_component(group, comp))
            start = label.copy()
            for i, j in candidates(maps, group, side, n, comp):
                label = united(sets, label, i, j) if verify else joined_labels(label, i, j)
            changed = np.nonzero(label != start)[0]
            pairs = np.unique(np.stack([fp[changed], fp[label[changed]]], 1), axis=0)
            if len(pairs):
                yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(pairs[:, k])) for k in (0, 1)], ["a", "b"])

    return dealt.mapInArrow(lean(run), "a long, b long")


def same_component(group: np.ndarray, comp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each row and the first one of its group and component."""
    order = np.lexsort((comp, group))
    new = np.append(True, (group[order][1:] != group[order][:-1]) | (comp[order][1:] != comp[order][:-1]))
    first = order[np.nonzero(new)[0]][np.cumsum(new) - 1]
    return order, first


def near_in_size(rows: DataFrame) -> DataFrame:
    """Rows of (g, part) that have another of a size near enough to be similar; rows of large groups all stay."""
    by = W.partitionBy("g", "part").orderBy("n")
    before, after = F.lag("n").over(by), F.lead("n").over(by)
    near = (before * DEN >= F.col("n") * NUM) | (F.col("n") * DEN >= after * NUM)
    return rows.withColumn("__near", near | F.col("large")).where("__near").drop("__near")


def spanned(rows: DataFrame, payload: str, values: DataFrame | None = None) -> DataFrame:
    """a, b: edges whose components are those of all links within groups. rows: g, fp, n and a payload, which comes from values
    by fp if they are given; rows without a partner of near size never fetch it.

    Large groups are split, first into parts that unite by themselves and with the group's first class, then into pairs of
    parts that still are of several components."""
    facts = rows.groupBy("g").agg(F.count("*").alias("k"), F.sum("n").alias("t"), F.min("fp").alias("lead"))
    parts = F.ceil(F.greatest(F.col("k") / BLOCK, F.col("t") / TOKENS)).cast("int")
    large = materialize(facts.select("g", "lead", parts.alias("parts")).where("parts > 1"), "large-groups")
    some = bool(large.head(1))
    spot = F.pmod(F.xxhash64("fp"), F.col("parts")).cast("int")
    if some:
        dealt = F.when(F.col("parts").isNull(), F.array(F.lit(0))).when(F.col("fp") == F.col("lead"), F.sequence(F.lit(0), F.col("parts") - 1)).otherwise(F.array(spot))
        met = rows.join(large, "g", "left").withColumn("large", F.col("parts").isNotNull()).withColumn("part", F.explode(dealt)).drop("lead", "parts")
    else:
        met = rows.withColumn("large", F.lit(False)).withColumn("part", F.lit(0))
    if values is not None:
        met = near_in_size(met).join(values, "fp")
    first = met.select("g", F.col("part").alias("part_a"), F.col("part").alias("part_b"), "part", "fp", F.col("fp").alias("comp"), "n", payload)
    links = materialize(tree_links(in_groups(first)), f"{payload}-links")
    if not some:
        return links
    label = components(links).withColumnRenamed("node", "fp")
    known = rows.select("g", "fp", "n").join(large, "g").join(label, "fp", "left").select("g", "fp", "n", F.coalesce("label", "fp").alias("comp"))
    again = block_parts(materialize(known, "large-rows"))
    again = again.join(values, "fp") if values is not None else again.join(rows.select("g", "fp", payload), ["g", "fp"])
    return links.unionByName(materialize(tree_links(in_groups(again)), f"{payload}-more-links"))


def in_groups(dealt: DataFrame) -> DataFrame:
    return dealt.repartition(partitions(dealt), "g", "part_a", "part_b").sortWithinPartitions("g", "part_a", "part_b")


def block_parts(told: DataFrame) -> DataFrame:
    """The rows of groups with several components, dealt to pairs of parts: g, part_a, part_b, part, fp, comp, n.

    A group's largest component needs no comparison within itself: its rows (parts 0, 1, ...) meet only the others' (parts
    -1, -2, ...), and these meet each other.
    """
    sizes = told.groupBy("g", "comp").agg(F.count("*").alias("c"), F.sum("n").alias("t"))
    facts = sizes.groupBy("g").agg(F.max(F.struct("c", "comp", "t")).alias("m"), F.sum("c").alias("c"), F.sum("t").alias("t"), F.count("*").alias("comps")).where("comps > 1")
    parts = lambda c, t: F.ceil(F.greatest(2 * c / BLOCK, 2 * t / TOKENS)).cast("int")
    split = facts.select("g", F.col("m.comp").alias("__main"), parts(F.col("m.c"), F.col("m.t")).alias("__p"), parts(F.col("c") - F.col("m.c"), F.col("t") - F.col("m.t")).alias("__q"))
    spot = F.xxhash64("fp")
    own = told.join(split, "g").withColumn("part", F.when(F.col("comp") == F.col("__main"), F.pmod(spot, F.col("__p"))).otherwise(-1 - F.pmod(spot, F.col("__q"))).cast("int"))
    others = F.sequence(-F.col("__q"), F.lit(-1))
    met = own.withColumn("__o", F.explode(F.when(F.col("part") >= 0, others).otherwise(F.concat(others, F.sequence(F.lit(0), F.col("__p") - 1)))))
    return met.select("g", F.least("part", "__o").alias("part_a"), F.greatest("part", "__o").alias("part_b"), "part", "fp", "comp", "n")


def similar_components(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, class_id, component_id, mark, node. class_id is the smallest doc_id with the same set; node names a
    component that has words."""
    told = materialize(describe(docs), "sets")
    base = told.where("n IS NOT NULL").select("doc_id", "mark", "n", "fp", "fp2", "wide")
    classes = materialize(base.where("n > 0").groupBy("fp", "fp2", "n").agg(F.min("doc_id").alias("doc_id"), F.min("mark").alias("mark"), F.first("wide").alias("wide")), "classes")
    repeats = told.where("n IS NULL").select(F.explode(F.arrays_zip("tokens", "times")).alias("r")).groupBy(F.col("r.tokens").alias("token")).agg(F.sum("r.times").alias("count"))
    top = repeats.orderBy(F.desc("count"), "token").limit(COMMON).toPandas()  # COMMON rows at most
    common = {"token": top["token"].to_numpy(np.int64).view(np.uint64), "n": top["count"].to_numpy(np.int64)}
    block = materialize(blocks(block_tokens(docs, common)), "blocks")
    sized = materialize(block.join(classes.select("fp", "n"), "fp").select("g", "fp", "n"), "sized-blocks")
    near = components(spanned(sized, "wide", classes.select("fp", "wide")))
    wanted = materialize(near.join(classes.select("fp", "mark"), near["node"] == F.col("fp")).select(F.col("label").alias("g"), "fp", "mark"), "wanted")
    sets = materialize(sets_of(docs, wanted), "candidate-sets")
    links = spanned(sets, "set")
    label = components(links)
    discard(block, sized, near, wanted, sets)
    # nodes of the link graph are 64-bit fingerprints: two different sets that share one (2^-64 a pair) would share their label
    named = classes.drop("wide").join(label.withColumnRenamed("node", "fp"), "fp", "left").withColumn("node", F.coalesce("label", "fp"))
    smallest = named.groupBy("node").agg(F.min("doc_id").alias("component_id"))
    final = named.join(smallest, "node").select(F.col("fp").alias("__f"), F.col("fp2").alias("__g"), F.col("n").alias("__n"), F.col("doc_id").alias("class_id"), "component_id", "node")
    joined = base.select("doc_id", "mark", "n", "fp", "fp2").join(final, (F.col("fp") == F.col("__f")) & (F.col("fp2") == F.col("__g")) & (F.col("n") == F.col("__n")), "left")
    own = [F.col("n").alias("n_shingles"), F.coalesce("class_id", "doc_id").alias("class_id"), F.coalesce("component_id", "doc_id").alias("component_id")]
    result = materialize(joined.select("doc_id", *own, "mark", "node"), "components")
    discard(told, classes, links, label)
    return result


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return similar_components(docs).select("doc_id", "n_shingles", "component_id", "class_id")
