"""Language identification by a bidirectional gated recurrent network over bytes, trained in numpy.

The network reads the bytes of one word (with a blank on either side) in both directions, and labels every position; a
document's probabilities are the mean over all its positions. It starts afresh at each word, so a word's sum of position
probabilities is computed once for all its occurrences in a batch, and a document's is the sum over its words' counts.

Training uses backpropagation through time over at most `SAMPLE_WORDS` words a language (a fixed bound on the learning sample),
drawn by hash from the whole texts of about `SAMPLE_DOCS` labelled documents; prediction reads every word of every text. Inputs
are the text alone.

Defined cases: null texts and texts without a letter are `und` with score 0; words longer than `LONGEST` bytes are read in
pieces of so many bytes; equal texts get equal answers; without any labelled row everything is `und`; an empty table gives an
empty result; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .jaccard import mix
from .packing import plain_texts, slices
from .session import lean, table

UNKNOWN = "und"
FOLDS = 5
#: Sizes of the learning sample: documents (about) and words a language, words of all languages, languages at most.
SAMPLE_DOCS, SAMPLE_WORDS, ALL_WORDS, LANGUAGES = 400, 6000, 600_000, 1000
HIDDEN, LONGEST, BATCH, STEPS, RATE, SEED = 16, 24, 256, 900, 0.01, 5
#: Words whose sums a worker keeps.
KEPT_WORDS = 300_000
LETTER = r"\p{L}"


def held_out(doc_id):
    return F.pmod(F.crc32(doc_id.cast("string")), F.lit(FOLDS)) == 0


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * np.tanh(0.5 * x) + 0.5


class ByteGru:
    """Parameters by direction: E (256, 3H) input gates, U (H, 2H) and V (H, H) recurrent, then W (2H, L) and c (L)."""

    def __init__(self, languages: int, hidden: int = HIDDEN, seed: int = SEED):
        rng = np.random.default_rng(seed)
        self.hidden = hidden
        self.p = {"W": rng.normal(0, 0.2, (2 * hidden, languages)), "c": np.zeros(languages)}
        for d in "fb":
            self.p |= {f"E{d}": rng.normal(0, 0.3, (256, 3 * hidden)), f"U{d}": rng.normal(0, 0.2, (hidden, 2 * hidden)), f"V{d}": rng.normal(0, 0.2, (hidden, hidden))}
        self.p = {k: v.astype(np.float32) for k, v in self.p.items()}

    def _forward(self, x: np.ndarray, live: np.ndarray, d: str) -> tuple[np.ndarray, list]:
        """States (T, B, H) of one direction. x, live: (T, B); positions that aren't live keep the state."""
        H, E, U, V = self.hidden, self.p[f"E{d}"], self.p[f"U{d}"], self.p[f"V{d}"]
        T, B = x.shape
        out, seen = np.zeros((T, B, H), np.float32), []
        h = np.zeros((B, H), np.float32)
        for t in range(T) if d == "f" else range(T - 1, -1, -1):
            e, m = E[x[t]], live[t][:, None]
            g = _sigmoid(e[:, : 2 * H] + h @ U)
            z, r = g[:, :H], g[:, H:]
            n = np.tanh(e[:, 2 * H :] + (r * h) @ V)
            new = np.where(m, z * h + (1 - z) * n, h)
            seen.append((t, h, z, r, n))
            out[t] = h = new
        return out, seen

    def positions(self, x: np.ndarray, live: np.ndarray) -> tuple[np.ndarray, tuple]:
        """Probabilities (T, B, L) of each position."""
        f, a = self._forward(x, live, "f")
        b, c = self._forward(x, live, "b")
        s = np.concatenate([f, b], 2)
        o = s @ self.p["W"] + self.p["c"]
        o = np.exp(o - o.max(2, keepdims=True))
        return o / o.sum(2, keepdims=True), (s, a, c)

    def gradients(self, x: np.ndarray, live: np.ndarray, y: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean loss over live positions and its gradients, back through time in both directions."""
        prob, (s, *both) = self.positions(x, live)
        T, B = x.shape
        total = max(1, int(live.sum()))
        picked = prob[np.arange(T)[:, None], np.arange(B)[None, :], y[None, :]]
        loss = float(-(np.log(np.maximum(picked, 1e-12)) * live).sum() / total)
        d = prob.copy()
        d[np.arange(T)[:, None], np.arange(B)[None, :], y[None, :]] -= 1
        d *= (live / total)[:, :, None]
        H, grad = self.hidden, {}
        grad["W"], grad["c"] = np.einsum("tbi,tbl->il", s, d), d.sum((0, 1))
        ds = d @ self.p["W"].T
        for name, seen, part in (("f", both[0], ds[:, :, :H]), ("b", both[1], ds[:, :, H:])):
            U, V = self.p[f"U{name}"], self.p[f"V{name}"]
            gE, gU, gV = np.zeros_like(self.p[f"E{name}"]), np.zeros_like(U), np.zeros_like(V)
            dh = np.zeros((B, H), np.float32)
            for t, h, z, r, n in reversed(seen):
                m = live[t][:, None]
                g = dh + part[t]
                gm = g * m
                dn = gm * (1 - z) * (1 - n * n)
                drh = dn @ V.T
                dg = np.concatenate([gm * (h - n) * z * (1 - z), drh * h * r * (1 - r)], 1)
                gV += (r * h).T @ dn
                gU += h.T @ dg
                np.add.at(gE, x[t], np.concatenate([dg, dn], 1))
                dh = np.where(m, gm * z + drh * r + dg @ U.T, g)
            grad |= {f"E{name}": gE, f"U{name}": gU, f"V{name}": gV}
        return loss, grad

    def train(self, words: list[bytes], labels: np.ndarray, steps: int = STEPS, batch: int = BATCH, rate: float = RATE, seed: int = SEED) -> list[float]:
        rng = np.random.default_rng(seed)
        first = {k: np.zeros_like(v) for k, v in self.p.items()}
        second = {k: np.zeros_like(v) for k, v in self.p.items()}
        losses = []
        for i in range(1, steps + 1):
            at = rng.integers(0, len(words), batch)
            x, live = padded([words[k] for k in at])
            loss, grad = self.gradients(x, live, labels[at])
            losses.append(loss)
            now = rate * (1 - 0.9 * i / steps)
            for k, g in grad.items():
                first[k] = 0.9 * first[k] + 0.1 * g
                second[k] = 0.999 * second[k] + 0.001 * g * g
                self.p[k] = (self.p[k] - now * (first[k] / (1 - 0.9**i)) / (np.sqrt(second[k] / (1 - 0.999**i)) + 1e-8)).astype(np.float32)
        return losses

    def word_sums(self, words: list[bytes]) -> np.ndarray:
        """Sums over positions of each word's probabilities, and the number of positions in the last column."""
        out = np.zeros((len(words), self.p["c"].size + 1), np.float32)
        order = np.argsort([len(w) for w in words], kind="stable")
        for k in range(0, len(order), 4096):
            at = order[k : k + 4096]
            x, live = padded([words[i] for i in at])
            prob, _ = self.positions(x, live)
            out[at, :-1] = (prob * live[:, :, None]).sum(0)
            out[at, -1] = live.sum(0)
        return out


def padded(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    size = max(map(len, words)) + 2
    x = np.frombuffer(b"".join((b" " + w).ljust(size) for w in words), np.uint8).reshape(len(words), size)
    live = np.arange(size)[None, :] < (np.fromiter(map(len, words), np.int64, len(words)) + 2)[:, None]
    return np.ascontiguousarray(x.T), np.ascontiguousarray(live.T)


def bits(word: bytes) -> list[bytes]:
    """Pieces of at most LONGEST bytes that don't cut a character."""
    if len(word) <= LONGEST:
        return [word] if word else []
    out, at = [], 0
    while at < len(word):
        end = min(at + LONGEST, len(word))
        while end < len(word) and word[end] & 0xC0 == 0x80 and end > at + LONGEST - 4:
            end -= 1
        out.append(word[at:end])
        at = end
    return out


def learn(docs: DataFrame) -> tuple[ByteGru, list[str]] | None:
    """Trains on rows (doc_id, text, lang) whose lang is known and whose id isn't held out."""
    known = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    counts = {r["lang"]: r["count"] for r in known.groupBy("lang").count().limit(LANGUAGES + 1).collect()}
    if not counts:
        return None
    if len(counts) > LANGUAGES:
        raise ValueError(f"more than {LANGUAGES} languages")
    # about SAMPLE_DOCS of each language by a fixed hash of the id
    share = F.lit(0.0)
    for lang, n in counts.items():
        share = F.when(F.col("lang") == lang, F.lit(SAMPLE_DOCS / n)).otherwise(share)
    drawn = known.where(F.pmod(F.xxhash64("doc_id", F.lit(3)), F.lit(1 << 20)) < share * (1 << 20)).select("doc_id", "lang", "text")
    names = sorted(counts)
    least = Window.partitionBy("lang").orderBy("h", "word")
    # so many rows a language at most, whatever the texts' lengths
    most = min(SAMPLE_WORDS, ALL_WORDS // len(names))
    rows = drawn_words(drawn).withColumn("__n", F.row_number().over(least)).where(F.col("__n") <= most).orderBy("lang", "h", "word").collect()
    words = [bytes(r["word"]) for r in rows]
    labels = [names.index(r["lang"]) for r in rows]
    if not words:
        return None
    model = ByteGru(len(names))
    model.train(words, np.array(labels))
    return model, names


def drawn_words(docs: DataFrame) -> DataFrame:
    """lang, h, word: of each task's whole texts the SAMPLE_WORDS words a language with the least hashes of document and place.
    The least of all tasks' are the least of all words, however the texts are dealt."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: dict[str, list[tuple[int, bytes]]] = {}
        for whole in batches:
            for batch in slices(whole, "text"):
                for doc, lang, text in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "lang", "text")), strict=True):
                    own = [b for w in prepared(text) for b in bits(w)]
                    h = mix(mix(np.array([doc or 0], np.int64).view(np.uint64)) + np.arange(1, len(own) + 1, dtype=np.uint64)).view(np.int64)
                    at = np.argsort(h, kind="stable")[:SAMPLE_WORDS].tolist()
                    kept.setdefault(lang, []).extend((int(h[i]), own[i]) for i in at)
                    if len(kept[lang]) > 4 * SAMPLE_WORDS:
                        kept[lang] = sorted(kept[lang])[:SAMPLE_WORDS]
        for lang, found in kept.items():
            if found:
                h, word = zip(*sorted(found)[:SAMPLE_WORDS], strict=True)
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(h), pa.string()), pa.array(h, pa.int64()), pa.array(word, pa.binary())], ["lang", "h", "word"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "lang", "text").mapInArrow(lean(run), "lang string, h long, word binary")


def prepared(text: str) -> list[bytes]:
    return text.lower().encode().split()


def predict(docs: DataFrame, learned: tuple[ByteGru, list[str]] | None) -> DataFrame:
    """doc_id, lang_pred, score."""
    names = learned[1] if learned else []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[bytes, int] = {}
        sums = np.zeros((0, len(names) + 1), np.float32)
        for whole in batches:
            for batch in slices(whole, "text"):
                text = batch.column("text").cast(pa.large_string())
                letters = pc.fill_null(pc.match_substring_regex(text, LETTER), False).to_numpy(zero_copy_only=False)
                if learned is None or not letters.any():
                    yield _answers(batch, [UNKNOWN] * batch.num_rows, np.zeros(batch.num_rows))
                    continue
                split = pc.ascii_split_whitespace(pc.utf8_lower(plain_texts(text)))
                flat = split.flatten().dictionary_encode()
                row = np.repeat(np.arange(batch.num_rows), pc.list_value_length(split).to_numpy(zero_copy_only=False))
                distinct = flat.dictionary.cast(pa.large_binary()).to_pylist()
                if len(seen) + len(distinct) > KEPT_WORDS:
                    seen, sums = {}, np.zeros((0, len(names) + 1), np.float32)
                new = [w for w in distinct if w not in seen]
                if new:
                    pieces = [bits(w) for w in new]
                    n = np.fromiter(map(len, pieces), np.int64, len(pieces))
                    got = np.zeros((len(new), len(names) + 1), np.float32)
                    np.add.at(got, np.repeat(np.arange(len(new)), n), learned[0].word_sums([b for p in pieces for b in p]) if n.sum() else got[:0])
                    seen.update(zip(new, range(len(sums), len(sums) + len(new)), strict=True))
                    sums = np.concatenate([sums, got])
                each = sums[np.fromiter((seen[w] for w in distinct), np.int64, len(distinct))]
                codes = flat.indices.to_numpy(zero_copy_only=False)
                pooled = np.stack([np.bincount(row, each[codes, k].astype(np.float64), batch.num_rows) for k in range(len(names) + 1)], 1)
                # rounded, since a word's sums differ in their last digits with the words it was read beside
                mean = np.round(pooled[:, :-1] / np.maximum(pooled[:, -1:], 1), 5)
                best = mean.argmax(1)
                score = np.where(letters, np.clip(mean[np.arange(len(best)), best], 0, 1), 0.0)
                yield _answers(batch, [names[b] if ok else UNKNOWN for b, ok in zip(best.tolist(), letters.tolist(), strict=True)], score)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(lean(run), "doc_id long, lang_pred string, score double")


def _answers(batch: pa.RecordBatch, lang: list[str], score: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(lang, pa.string()), pa.array(score, pa.float64())], ["doc_id", "lang_pred", "score"])


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    found = predict(docs, learn(docs))
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def fold(doc_id: int) -> int:
    """The remainder that held_out() tests, in Python."""
    return zlib.crc32(str(doc_id).encode()) % FOLDS
