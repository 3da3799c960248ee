"""A quality classifier from weak labels.

Overlapping heuristics vote good, bad or abstain on each document. Expectation-maximisation over the counts of vote patterns
(a table of fixed size, whatever the corpus) estimates each heuristic's accuracy for good and bad documents and the share of
good ones. The posteriors are the labels of a hashed linear scorer, trained by gradient descent on about `SAMPLE` documents,
twice as many at most; it then scores every document from the shapes of its words. Learning and scoring read whole texts.

Defined cases: null, empty and blank texts vote by length alone and are scored from the length feature; equal texts get equal
scores; an empty table gives an empty result; texts of any length are read whole; other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .jaccard import word_hashes
from .packing import plain_texts, slices
from .session import lean, materialize, table

#: Heuristics in the order of their votes; each has a share of something and two limits: good and bad.
#: (name, which side is bad, bad beyond, good within).
RULES = (
    ("symbols", "high", 0.10, 0.02), ("shouts", "high", 0.20, 0.05), ("capitals", "high", 0.50, 0.20), ("bars", "high", 0.10, 0.02),
    ("variety", "low", 0.25, 0.40), ("sentences", "low", 0.02, 0.04), ("length", "low", 30, 60),
    ("odd", "high", 0.25, 0.08), ("echoes", "high", 0.20, 0.05), ("commonest", "high", 0.25, 0.15),
)
SAMPLE = 20_000
BUCKETS = 1 << 14
EPOCHS, RATE, BATCH, DECAY, SEED = 12, 0.5, 256, 1e-5, 7
THRESHOLD = 0.5
#: A word is odd if it holds anything but letters and digits, or the same mark twice, beyond common punctuation.
PLAIN = re.compile(r"^[\w.,;:?!'’()\"«»-]*$")
TWICE = re.compile(r"([^\w\s])\1")
SYMBOLS = re.compile(r"[#*$%&<>{}\\^~=+_]")
FEATURES = "doc_id long, n_words long, pattern int, buckets array<int>, weights array<float>"


def shape(word: str) -> str:
    """Small letters as a, capitals as A, digits as 0, other characters as they are; runs count once, eight of them at most."""
    out = []
    for c in word:
        k = "0" if c.isdigit() else "A" if c.isupper() else "a" if c.isalpha() else c
        if out[-1:] != [k]:
            out.append(k)
    return "".join(out[:8])


class Reader:
    """Counts and features of batches of texts, from facts about each distinct word that a worker keeps."""

    def __init__(self):
        self.seen: dict[str, int] = {}
        self.facts: list[tuple[int, ...]] = []

    def facts_of(self, words: list[str]) -> np.ndarray:
        if len(self.seen) + len(words) > 300_000:
            self.seen, self.facts = {}, []
        new = [w for w in words if w not in self.seen]
        shapes = [shape(w) for w in new]
        bucket = (word_hashes(pa.array(shapes, pa.string())) % np.uint64(BUCKETS - 64)).astype(np.int64).tolist() if new else []
        for w, b in zip(new, bucket, strict=True):
            letters = sum(map(str.isalpha, w))
            self.seen[w] = len(self.facts)
            self.facts.append((b, len(w), len(SYMBOLS.findall(w)), w.count("!"), sum(map(str.isupper, w)), w.count("|"), letters, int(w[-1] in ".?!…:"), int(not PLAIN.match(w) or bool(TWICE.search(w)))))
        return np.array(self.facts, np.int64).reshape(-1, 9)[np.fromiter((self.seen[w] for w in words), np.int64, len(words))]

    def read(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Shares (rows by rules), and features as rows, buckets and weights, and number of words."""
        split = pc.ascii_split_whitespace(plain_texts(texts))
        flat = split.flatten()
        row = np.repeat(np.arange(len(texts)), pc.list_value_length(split).to_numpy(zero_copy_only=False))
        real = pc.not_equal(pc.binary_length(flat), 0)
        row, words = row[real.to_numpy(zero_copy_only=False)], flat.filter(real).dictionary_encode()
        facts = self.facts_of(words.dictionary.to_pylist())
        codes = words.indices.to_numpy(zero_copy_only=False)
        n, rows = np.bincount(row, minlength=len(texts)), len(texts)
        total = lambda k: np.bincount(row, facts[codes, k].astype(np.float64), rows) if len(codes) else np.zeros(rows)
        per = lambda a, b: a / np.maximum(b, 1)
        pairs, times = np.unique(row.astype(np.int64) << 32 | codes, return_counts=True)
        most = np.zeros(rows)
        np.maximum.at(most, pairs >> 32, times)
        echo = np.bincount(row[1:][(codes[1:] == codes[:-1]) & (row[1:] == row[:-1])], minlength=rows)
        kinds = np.bincount(pairs >> 32, minlength=rows)
        # longer texts repeat more by nature: variety is of kinds against the square root's growth beyond 200 words
        variety = per(kinds, np.where(n > 200, np.sqrt(n * 200.0), n))
        shares = np.stack([per(total(2), total(1)), per(total(3), n), per(total(4), total(6)), per(total(5), n), variety, per(total(7), n), n.astype(np.float64), per(total(8), n), per(echo, n), per(most, np.maximum(n, 20))], 1)
        # features: shares of word shapes, and steps of the shares themselves in the last 64 buckets
        key = row.astype(np.int64) << 32 | facts[codes, 0] if len(codes) else np.zeros(0, np.int64)
        key, times = np.unique(key, return_counts=True)
        r, b, v = key >> 32, key & 0xFFFFFFFF, times / np.maximum(n[key >> 32], 1)
        size, mixed = np.minimum(np.log2(n + 1).astype(np.int64), 15), np.clip((variety * 10).astype(np.int64), 0, 15)
        ends = np.clip((shares[:, 5] * 100).astype(np.int64), 0, 15)
        extra = [(np.arange(rows), BUCKETS - 64 + k * 16 + x, np.full(rows, 0.5)) for k, x in enumerate((size, mixed, ends))]
        return shares, *(np.concatenate([x, *(e[i] for e in extra)]) for i, x in enumerate((r, b, v))), n


def votes_of(shares: np.ndarray) -> np.ndarray:
    """Votes as digits: 0 abstains, 1 good, 2 bad."""
    out = np.zeros(shares.shape, np.int64)
    for k, (_, way, bad, good) in enumerate(RULES):
        x = shares[:, k]
        out[:, k] = np.where(x > bad, 2, np.where(x <= good, 1, 0)) if way == "high" else np.where(x < bad, 2, np.where(x >= good, 1, 0))
    return out


def _codes(votes: np.ndarray) -> np.ndarray:
    return votes @ (3 ** np.arange(votes.shape[1]))


def estimate(patterns: dict[int, int], rules: int = len(RULES), rounds: int = 200) -> tuple[np.ndarray, float, dict[int, float]]:
    """EM over counts of patterns: accuracy[rule, class, vote], the share of good, and each pattern's posterior of good.

    Starts from heuristics that seldom call a good document bad, and miss most bad ones, since each sees one fault only; a
    little smoothing keeps rare votes possible.
    """
    codes, n = np.array(list(patterns), np.int64), np.array(list(patterns.values()), np.float64)
    votes = codes[:, None] // 3 ** np.arange(rules) % 3
    accuracy = np.tile(np.array([[0.13, 0.85, 0.02], [0.1, 0.6, 0.3]]), (rules, 1, 1))
    good = 0.8
    for _ in range(rounds):
        like = [np.log(p) + np.log(accuracy[np.arange(rules), c, votes]).sum(1) for c, p in ((0, good), (1, 1 - good))]
        post = 1 / (1 + np.exp(np.clip(like[1] - like[0], -500, 500)))
        was = good
        good = float(np.clip((n * post).sum() / n.sum(), 0.02, 0.98))
        for c, w in ((0, n * post), (1, n * (1 - post))):
            for k in range(rules):
                x = np.bincount(votes[:, k], w, 3) + np.array([1.0, 2.0, 0.5] if c == 0 else [1.0, 1.0, 1.0])
                accuracy[k, c] = x / x.sum()
        if abs(good - was) < 1e-9:
            break
    return accuracy, good, dict(zip(codes.tolist(), post.tolist(), strict=True))


def features(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, pattern of votes, and the whole text's features: buckets and weights."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = Reader()
        for whole in batches:
            for batch in slices(whole, "text"):
                shares, r, b, v, n = reader.read(batch.column("text"))
                order = np.argsort(r, kind="stable")
                at = pa.array(np.append(0, np.cumsum(np.bincount(r, minlength=batch.num_rows))), pa.int32())
                lists = [pa.ListArray.from_arrays(at, pa.array(x[order], k)) for x, k in ((b, pa.int32()), (v, pa.float32()))]
                out = [batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(_codes(votes_of(shares)), pa.int32()), *lists]
                yield pa.RecordBatch.from_arrays(out, ["doc_id", "n_words", "pattern", "buckets", "weights"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(lean(run), FEATURES)


def train(rows: Iterator[tuple[np.ndarray, np.ndarray, float]], seed: int = SEED) -> np.ndarray:
    """Weights of a logistic scorer over hashed features, from buckets, weights and label of each row; the last weight is the
    constant."""
    weights = np.zeros(BUCKETS + 1)
    rows = list(rows)
    if not rows:
        return weights
    b, v = (np.concatenate([x[k] for x in rows]) for k in (0, 1))
    y = np.array([x[2] for x in rows])
    ends = np.append(0, np.cumsum([len(x[0]) for x in rows]))
    del rows
    rng, power = np.random.default_rng(seed), np.zeros(BUCKETS + 1)
    for _ in range(EPOCHS):
        mixed = rng.permutation(len(y))
        for k in range(0, len(mixed), BATCH):
            at = mixed[k : k + BATCH]
            n = ends[at + 1] - ends[at]
            i = np.repeat(ends[at] - (np.cumsum(n) - n), n) + np.arange(n.sum())
            row = np.repeat(np.arange(len(at)), n)
            p = 1 / (1 + np.exp(-np.clip(np.bincount(row, weights[b[i]] * v[i], len(at)) + weights[-1], -30, 30)))
            gap = (p - y[at]) / len(at)
            grad = np.bincount(b[i], gap[row] * v[i], BUCKETS + 1)
            grad[-1] = gap.sum()
            grad += DECAY * weights
            power += grad * grad
            weights -= RATE * grad / (np.sqrt(power) + 1e-8)
    return weights


def score(read: DataFrame, weights: np.ndarray) -> DataFrame:
    """doc_id, n_words, pattern, score of the rows of features()."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = batch.column("buckets")
            row = np.repeat(np.arange(batch.num_rows), pc.list_value_length(own).to_numpy(zero_copy_only=False))
            b, v = (batch.column(c).flatten().to_numpy(zero_copy_only=False) for c in ("buckets", "weights"))
            p = 1 / (1 + np.exp(-np.clip(np.bincount(row, weights[b] * v, batch.num_rows) + weights[-1], -30, 30)))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc_id", "n_words", "pattern")), pa.array(p, pa.float64())], ["doc_id", "n_words", "pattern", "score"])

    return read.mapInArrow(lean(run), "doc_id long, n_words long, pattern int, score double")


def classify(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, posterior (of the votes), score (of the scorer), kept (by the score alone)."""
    # every text is read once: its features, not the text, serve the votes, the learning and the scores
    read = materialize(features(docs), "features")
    patterns = {r["pattern"]: r["count"] for r in read.groupBy("pattern").count().collect()}  # 3 ** rules rows at most
    if not patterns:
        return docs.select(F.col("doc_id").cast("long"), F.lit(0).cast("long").alias("n_words"), F.lit(0.0).alias("posterior"), F.lit(0.0).alias("score"), F.lit(False).alias("kept"))
    _, _, posterior = estimate(patterns)
    total = sum(patterns.values())
    # about SAMPLE documents by a fixed hash; those of either side weigh alike, so half comes from likely bad ones
    bad = sum(n for p, n in patterns.items() if posterior[p] < 0.5)
    low = [p for p in patterns if posterior[p] < 0.5]
    share = F.when(F.col("pattern").isin(low), F.lit(SAMPLE / 2 / max(1, bad))).otherwise(F.lit(SAMPLE / 2 / max(1, total - bad)))
    drawn = read.where(F.pmod(F.xxhash64("doc_id", F.lit(4)), F.lit(1 << 20)) < share * (1 << 20))
    rows = drawn.orderBy("doc_id", "pattern", "buckets", "weights").limit(2 * SAMPLE).toLocalIterator()
    weights = train((np.array(r["buckets"], np.int32), np.array(r["weights"], np.float32), posterior[r["pattern"]]) for r in rows)
    table_of = F.create_map(*[x for p, q in posterior.items() for x in (F.lit(p), F.lit(float(q)))])
    found = score(read, weights).withColumn("posterior", F.element_at(table_of, F.col("pattern")))
    return found.select("doc_id", "n_words", "posterior", "score", (F.col("score") >= THRESHOLD).alias("kept"))


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return classify(docs)
