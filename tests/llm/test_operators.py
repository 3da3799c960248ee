"""Operators on small tables: brute force, round trips, held-out accuracy, and odd rows."""

import hashlib
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from paretoscope.llm import jaccard, language, media, mixing, packing, quality_rules, suffix, url_filters, warc, weak_labels

DOCS = "doc_id long, text string, lang string, source string, n_chars long, n long, size long, key string"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def passage(seed, n):
    rng = np.random.default_rng(seed)
    return " ".join("".join(rng.choice(list("abcdefgh"), 5)) for _ in range(n))


def odd_texts():
    a, b = passage(1, 120), passage(2, 90)
    near = a.split()
    near[7] = "CHANGED"
    return [
        None, "", " \n\t ", "one", "one two three", "ONE two three", a, a, a.upper(), " ".join(near), passage(3, 60) + " " + b, passage(4, 70) + "\n" + b, "é" * 500, "-" * 900, "-" * 900 + "x",
        "x " * 3000, passage(5, 4000), "word\x0bwith\x0cmarks\r\nand\x00nul", "日本語 テキスト", "same line\n" * 30 + passage(6, 60), a + " " + b,
    ]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, "en" if i % 2 else None, (None, "a", "", "b")[i % 4], None, 7, 9, "k") for i, t in enumerate(odd_texts())]
    return spark.createDataFrame(rows, DOCS).repartition(3).cache()


@pytest.fixture(scope="module")
def none(odd):
    return odd.where("doc_id < 0")


def words(t):
    return WORD.findall(t or "")


def shingles(t):
    w = words(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def test_jaccard_components(odd, none):
    sets = [shingles(t) for t in odd_texts()]
    label = list(range(len(sets)))
    for _ in sets:
        for i, x in enumerate(sets):
            for j, y in enumerate(sets):
                if x and y and 100 * len(x & y) >= 80 * len(x | y):
                    label[i] = label[j] = min(label[i], label[j])
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.similar_components(odd).collect()}
    assert got == {i: (len(s), label[i]) for i, s in enumerate(sets)}
    assert jaccard.similar_components(none).count() == 0


def test_shingles_of_shifted_slices():
    texts = pa.array(["Ünter EINS zwei", "ñandú Tres cuatro", None, "é A b c d e f g", "x"] * 3)
    whole, n = jaccard.shingle_sets(texts)
    parts = [jaccard.shingle_sets(texts.slice(i, 4)) for i in range(0, 15, 4)]
    assert (np.concatenate([p[0] for p in parts]) == whole).all() and (np.concatenate([p[1] for p in parts]) == n).all()


def similar_sets(count=300):
    """Tokens, sizes and brute-force links of groups of similar sets whose bitmaps have several widths."""
    rng = np.random.default_rng(3)
    sets = [set(rng.choice(50_000, int(k), replace=False).tolist()) for k in rng.choice([40, 120, 128, 250, 260, 600], 40)]
    for i in range(count - 40):
        s = set(sets[i % 40])
        for _ in range(rng.integers(0, max(2, len(s) // 8))):
            s.discard(next(iter(s)))
            s.add(int(rng.integers(50_000)))
        sets.append(s)
    tokens = [np.sort(np.fromiter(s, np.uint64, len(s))) for s in sets]
    links = {(j, i) for i in range(count) for j in range(i) if 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j])}
    return tokens, np.array([len(s) for s in sets]), links


def test_signature_trees_lose_no_link():
    tokens, n, links = similar_sets()
    maps, one = jaccard.bitmaps(np.concatenate(tokens), n), np.zeros(len(n), np.int64)
    pairs = lambda *a: [(min(p, q), max(p, q)) for i, j in jaccard.candidates(maps, *a) for p, q in zip(i.tolist(), j.tolist())]
    found = pairs(one, one, n, np.arange(len(n)))
    assert links <= set(found) and len(found) == len(set(found)) < 3 * len(links) and len(links) > 300
    side = 1 + np.arange(len(n)) % 2
    assert {p for p in links if (p[0] + p[1]) % 2} == set(pairs(one, side, n, np.arange(len(n)))) & links
    assert not pairs(one, one, n, one) and not set(pairs(np.arange(len(n)) % 3, one, n, np.arange(len(n)))) - {p for p in found if not (p[0] - p[1]) % 3}


def test_united_sets_have_the_components_of_links():
    tokens, n, links = similar_sets()
    i, j = np.triu_indices(len(n), 1)
    whole = jaccard.joined_labels(np.arange(len(n)), *np.array(sorted(links)).T)
    sets = jaccard.Sets([x.tobytes() for x in tokens], n)
    assert (jaccard.united(sets, np.arange(len(n)), i, j) == whole).all()
    good = sets.linked(i, j)
    assert set(zip(i[good].tolist(), j[good].tolist())) == links


def rows_of(df):
    return sorted((r.doc_id, r.n_shingles, r.component_id) for r in df.select("doc_id", "n_shingles", "component_id").collect())


def test_split_groups_and_large_blocks_lose_nothing(spark, odd, monkeypatch):
    rng = np.random.default_rng(4)
    bases = [passage(50 + k, 200).split() for k in range(3)]
    texts = []
    for i in range(90):
        w = list(bases[i % 3])
        for _ in range(rng.integers(0, 4)):
            w[int(rng.integers(200))] = f"x{i}"
        texts.append(" ".join(w + [f"tail{i}"] * (i % 2)))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").unionByName(odd.select(F.col("doc_id") + 1000, "text").toDF("doc_id", "text")).repartition(3).cache()
    before = rows_of(jaccard.similar_components(docs))
    assert len({c for _, _, c in before}) < 40
    monkeypatch.setattr(jaccard, "BLOCK", 5)
    assert rows_of(jaccard.similar_components(docs)) == before
    tokens = spark.createDataFrame([(t, f) for t in range(40) for f in range(t + 1)] + [(7, 3)] * 5, "token long, fp long")
    want = sorted(tuple(range(t + 1)) for t in range(1, 40))
    for run, held in ((1 << 20, 100_000), (1 << 20, 10), (16, 8)):
        found = jaccard.block_runs(iter(batches_of(tokens.orderBy("token", "fp").toArrow(), 7)), run, held, 9)
        got = {}
        for batch in found:
            for r in batch.to_pylist():
                got.setdefault((r["g"], r["g2"]), set()).update(np.array(r["members"], np.int64).tolist())
        assert sorted(tuple(sorted(x)) for x in got.values()) == want, (run, held)


def batches_of(table, rows):
    return table.combine_chunks().to_batches(max_chunksize=rows)


def test_jaccard_rows_without_and_with_repeated_ids(spark):
    a, b = passage(11, 80), passage(12, 80)
    docs = spark.createDataFrame([(None, a), (None, a + " x"), (7, a + " y"), (7, b), (7, b), (None, b + " z"), (None, passage(13, 70))], "doc_id long, text string").repartition(2)
    got = sorted((str(r.doc_id), r.n_shingles, r.component_id) for r in jaccard.similar_components(docs).collect())
    assert got == [("7", 76, 7), ("7", 76, 7), ("7", 77, 7), ("None", 66, None), ("None", 76, 7), ("None", 77, 7), ("None", 77, 7)]


def test_url_filters(spark):
    entries = spark.sql("SELECT * FROM VALUES ('ads.example.com', 'spam', DATE '2023-01-05', true), ('ads.example.com', 'spam', DATE '2023-03-01', false), ('example.org', 'adult', DATE '2023-02-01', true), ('example.org/ok', 'malware', DATE '2023-02-01', true), ('gone.net', 'spam', DATE '2023-01-01', false), (null, 'spam', DATE '2023-01-01', true) t(pattern, category, day, added)")
    rows = [("http://ads.example.com/x", "2023-01-04"), ("http://ads.example.com/x", "2023-01-05"), ("http://ads.example.com/x", "2023-02-28"), ("http://ads.example.com/x", "2023-03-01"), ("https://a.b.EXAMPLE.org:80/", "2023-04-01"), ("https://example.org/ok/x", "2023-04-01"), ("https://gone.net", "2023-04-01"), (None, "2023-04-01"), ("no url", "2023-04-01"), ("http://example.org", None)]
    caps = spark.createDataFrame([(i, u, d, "clash") for i, (u, d) in enumerate(rows)], "i int, url string, fetched string, pattern string").withColumn("fetched", F.to_date("fetched"))
    got = {r.i: (r.pattern, r.blocked) for r in url_filters.judge(caps, entries).collect()}
    no = (None, False)
    assert got == {0: no, 1: ("ads.example.com", True), 2: ("ads.example.com", True), 3: no, 4: ("example.org", True), 5: ("example.org/ok", True), 6: no, 7: no, 8: no, 9: no}
    assert url_filters.judge(caps.where("i < 0"), entries).count() == 0 and not any(r.blocked for r in url_filters.judge(caps, entries.where("false")).collect())


def test_quality_rules(odd, none):
    for r in quality_rules.apply_rules(odd).collect():
        t = r.text or ""
        w = words(t)
        tri = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
        covered = {i + k for i, x in enumerate(tri) if tri.count(x) > 1 for k in range(3)} if len(w) < 500 else set(range(len(w))) if t.startswith("x x") else set()
        lines = [x for x in t.split("\n") if words(x)]
        want = (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(covered))
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want
        assert r.base_failed == (len(w) < 50 or 2 * len(covered) > len(w)) and not (r.base_failed and r.kept)
    assert quality_rules.apply_rules(none).count() == 0


def test_lines_go_before_documents(spark):
    prose = passage(8, 200)
    texts = [prose + "\nClick here to subscribe to us", prose[:200] + "\n" + "Home | News | Sport | Mail\n" * 60, "ONE!! " * 100]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    a, b, c = quality_rules.apply_rules(df).orderBy("doc_id").collect()
    assert a.kept and a.clean_text == prose and not b.kept and not c.kept


def test_weak_labels(spark, odd, none):
    good = [". ".join(passage(i, 12) for i in range(k, k + 8)).capitalize() + "." for k in range(60)]
    bad = [" ".join(w + "***" for w in words(g)) for g in good[:10]] + [" ".join(w.upper() + "!!" for w in words(g)) for g in good[10:20]] + [" ".join([words(g)[0]] * 90) for g in good[20:25]]
    df = spark.createDataFrame(list(enumerate(good + bad)), "doc_id long, text string")
    got = {r.doc_id: r.kept for r in weak_labels.classify(df).collect()}
    assert all(got[i] for i in range(60)) and not any(got[i] for i in range(60, 85))
    assert weak_labels.classify(odd).count() == len(odd_texts()) and weak_labels.classify(none).count() == 0
    accuracy, share, _ = weak_labels.estimate({0: 5, 1: 80, 2: 3})
    assert 0 < share < 1 and np.allclose(accuracy.sum(2), 1)


def test_tokens_and_packing(odd, none):
    from tokenizers import Tokenizer

    path = packing.default_tokenizer()
    own = Tokenizer.from_file(path)
    ids = [e.ids + [0] for e in own.encode_batch([t or "" for t in odd_texts()], add_special_tokens=False)]
    got = packing.pack(odd, path, 512).collect()
    placed, per = {}, {}
    for r in got:
        part = ids[r.doc_id][r.start : r.start + r.length]
        assert len(part) == r.length and r.start == 512 * r.piece and r.ids_crc32 == zlib.crc32(np.array(part, "<u4").tobytes())
        placed.setdefault(r.sequence_id, []).append((r.offset, r.length))
        per[r.doc_id] = per.get(r.doc_id, 0) + r.length
    assert per == {i: len(x) for i, x in enumerate(ids)}
    for own_parts in placed.values():
        at = 0
        for o, n in sorted(own_parts):
            assert o == at
            at += n
        assert at <= 512
    assert len(placed) <= sum(map(len, ids)) / 512 * 1.25 + 1 and packing.pack(none, path).count() == 0


@pytest.mark.parametrize("seed", range(6))
def test_plans_are_gapless(seed):
    rng = np.random.default_rng(seed)
    counts = {int(k): int(rng.integers(1, 40)) for k in rng.choice(np.arange(1, 65), 30, replace=False)}
    used, bins = {}, {}
    for length, rank, n, first, slots, offset in packing.plan(counts, 64).tolist():
        for i in range(n):
            used.setdefault(length, set()).add(rank + i)
            bins.setdefault(first + i // slots, []).append((offset + i % slots * length, length))
    assert used == {k: set(range(v)) for k, v in counts.items()}
    for parts in bins.values():
        assert all(a[0] + a[1] == b[0] for a, b in zip(sorted(parts), sorted(parts)[1:])) and min(parts)[0] == 0 and sum(p[1] for p in parts) <= 64


def test_media_round_trip(odd, none, tmp_path):
    got = media.media_columns(odd, f"file://{tmp_path}/m").collect()
    assert len(got) == len(odd_texts())
    for r in got:
        n, payload = media.payload_of(odd_texts()[r.doc_id])
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]))
        assert r.width == 576 and r.height == len(payload) // 576 and media.decode(media.encode(payload)) == payload
        with media.files.reading(r.shard) as f:
            assert hashlib.sha256(f.read_at(r.length, r.offset)).hexdigest() == r.media_sha256
    assert all(name.endswith(".png") for r in got for name, _ in media.members(r.shard))
    assert media.media_columns(none, f"file://{tmp_path}/e").count() == 0


def test_warc_round_trip(spark, tmp_path):
    html = ["<p>" + "x" * 200, "<p>" + "x" * 200, "short", "short", None, "", "é" * 60, "é" * 60, "<p>" + "x" * 200]
    pages = spark.createDataFrame([(10 - i, f"http://a/{i}" if i else None, h, 1) for i, h in enumerate(html)], "page_id long, url string, html string, n int").repartition(2)
    made = warc.write_archives(pages, f"file://{tmp_path}/w")
    got = {r.page_id: r for r in warc.read_archives(made).collect()}
    for i, h in enumerate(html):
        raw, r = (h or "").encode(), got[10 - i]
        first = min(10 - k for k, x in enumerate(html) if x == h) if len(raw) >= 100 else 10 - i
        assert (r.payload_bytes, r.payload_digest) == (len(raw), hashlib.sha256(raw).hexdigest())
        assert (r.record_type, r.refers_to) == (("response", None) if first == 10 - i else ("revisit", first))
    assert warc.read_archives(warc.write_archives(pages.where("false"), f"file://{tmp_path}/e")).count() == 0


def test_gru_gradients_and_accuracy():
    model = language.ByteGru(2, hidden=3)
    model.p = {k: v.astype(np.float64) for k, v in model.p.items()}
    x, live = language.padded([b"abc", b"zq"])
    y = np.array([0, 1])
    _, grad = model.gradients(x, live, y)
    for name in model.p:
        flat = model.p[name].reshape(-1)
        at = int(np.abs(grad[name].reshape(-1)).argmax())
        was, sides = flat[at], []
        for e in (1e-3, -1e-3):
            flat[at] = was + e
            sides.append(model.gradients(x, live, y)[0])
        flat[at] = was
        assert (sides[0] - sides[1]) / 2e-3 == pytest.approx(grad[name].reshape(-1)[at], rel=0.05)


def test_language(spark, sf, odd, none):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang")
    learned = language.learn(docs)
    got = {r.doc_id: r.lang_pred for r in language.predict(docs, learned).collect()}
    held = [(r.doc_id, r.lang) for r in docs.collect() if language.fold(r.doc_id) == 0]
    assert np.mean([got[i] == lang for i, lang in held]) > 0.95
    rows = {r.doc_id: (r.lang_pred, r.score) for r in language.predict(odd, learned).collect()}
    assert rows[0] == rows[1] == rows[2] == rows[13] == ("und", 0.0) and rows[6] == rows[7] and all(0 <= s <= 1 for _, s in rows.values())
    assert language.predict(none, learned).count() == 0 and language.learn(none) is None


def test_mixing(spark, odd, none):
    sizes = mixing.sized(odd.drop("size")).select("doc_id", "source", "size")
    assert {r.doc_id: r["size"] for r in sizes.collect()} == {i: len(words(t)) for i, t in enumerate(odd_texts())}
    big = spark.range(2000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, "hot").when(F.col("id") % 7 == 0, None).otherwise(F.concat(F.lit("s"), (F.col("id") % 4).cast("string"))).alias("source"), (F.col("id") * 37 % 400 + 1).alias("size"))
    mix = mixing.fit(big)
    out = mixing.apply(big, mix).toPandas()
    own = out.groupby("source", dropna=False).agg(total=("size", "sum"), stated=("source_size", "first"), target=("target", "first"), taken=("taken", "sum"))
    assert (own.total == own.stated).all() and (out.taken <= 2 * out["size"]).all() and ((own.taken - own.target).abs() <= 401).all()
    weight = dict(zip(sorted(s for s in own.index if isinstance(s, str)), (3, 1, 2, 3, 1, 2)))
    level = [t / weight[s] for s, t in own.target.items() if isinstance(s, str) and t < 2 * own.total[s] - 1e-6]
    assert own.target.sum() == pytest.approx(min(1.5, 2) * own.total.sum()) and max(level) == pytest.approx(min(level))
    again = mixing.apply(big, mixing.fit(big)).toPandas()
    assert out.sort_values("doc_id").taken.tolist() == again.sort_values("doc_id").taken.tolist()
    empty = none.select("doc_id", "source", "size")
    assert mixing.apply(empty, mixing.fit(empty)).count() == 0


def test_suffix_dedup(odd, none):
    raws = [(t or "").encode() for t in odd_texts()]
    count = {}
    for r in raws:
        for i in range(len(r) - 399):
            count[r[i : i + 400]] = count.get(r[i : i + 400], 0) + 1
    facts, marked = suffix.repeated_runs(odd)
    lost = {r.doc_id: r for r in suffix.cut_texts(odd, marked).join(facts.select("mark", "doc_id"), "mark").collect()}
    for f in facts.collect():
        r = raws[f.doc_id]
        gone = np.zeros(len(r), bool)
        for i in range(len(r) - 399):
            if count[r[i : i + 400]] > 1:
                gone[i : i + 400] = True
        n, spans = int(gone.sum()), int((gone & ~np.append(False, gone[:-1])).sum()) if len(gone) else 0
        got = (len(r), 1) if f.copy else (lost[f.doc_id].n_removed, lost[f.doc_id].n_spans) if f.doc_id in lost else (0, 0)
        assert (f.n_bytes, *got) == (len(r), n, spans), f.doc_id
    assert suffix.deduplicated(odd).count() == len(raws) and suffix.deduplicated(odd).columns == odd.columns
    assert suffix.deduplicated(none).count() == 0


@pytest.mark.parametrize("block, most", [(0.4, 60_000), (16_384, 200), (2, 150)])
def test_split_keys_and_slices_lose_nothing(spark, odd, monkeypatch, block, most):
    shared = passage(31, 100)
    more = [(100 + i, f"{passage(40 + i, 30)} {shared} {passage(90 + i, 30)}") for i in range(12)] + [(200, "ab" * 700), (201, "ab" * 650 + "c"), (202, shared + shared)]
    docs = odd.select("doc_id", "text").unionByName(spark.createDataFrame(more, "doc_id long, text string")).repartition(3).cache()
    rows = sorted((r.doc_id, r.text) for r in docs.collect())
    monkeypatch.setattr(suffix, "BLOCK", block)
    monkeypatch.setattr(suffix, "SORTED", most)
    got = {r.doc_id: r.text for r in suffix.deduplicated(docs).collect()}
    for (i, t), (_, _, rest) in zip(rows, brute_removed([(t or "").encode() for _, t in rows])):
        assert (got[i] or "") == rest.decode("utf-8", "ignore"), i


def check_order(strings, starts_of):
    """The order and common prefixes of two_stage against sorting the strings of 400 bytes."""
    data = np.frombuffer(b"".join(x + b"\0" for x in strings) + bytes(suffix.LENGTH), np.uint8)
    first = np.cumsum([0] + [len(x) + 1 for x in strings])
    starts = np.concatenate([f + np.arange(len(x) - 399) for f, x in zip(first.tolist(), strings)])[:: starts_of]
    ranked, common = suffix.two_stage(data, starts)
    text = [data[i : i + 400].tobytes() for i in ranked.tolist()]
    assert sorted(ranked.tolist()) == starts.tolist() and text == sorted(text)
    lcp = [next((k for k in range(400) if x[k] != y[k]), 400) for x, y in zip(text, text[1:])]
    assert common.tolist() == [0, *lcp]


@pytest.mark.parametrize("alphabet", [b"ab", b"abcdefgh \n", bytes(range(1, 246))])
@pytest.mark.parametrize("step", [1, 7])
def test_two_stage_order(alphabet, step):
    rng = np.random.default_rng(len(alphabet))
    base = rng.choice(np.frombuffer(alphabet, np.uint8), 2000).tobytes()
    check_order([base[a : a + 500] for a in rng.integers(0, 1500, 6).tolist()] + [base[:100] + b"b" * 450, b"b" * 430 + base[:90], b"c" * 410, b"zyx" + b"b" * 420 + b"a"], step)


def brute_removed(raws):
    """Bytes removed and spans of each text by counting all strings of 400 bytes."""
    count, out = {}, []
    for r in raws:
        for i in range(len(r) - 399):
            count[r[i : i + 400]] = count.get(r[i : i + 400], 0) + 1
    for r in raws:
        gone = np.zeros(len(r) + 1, bool)
        for i in range(len(r) - 399):
            gone[i : i + 400] |= count[r[i : i + 400]] > 1
        out.append((int(gone.sum()), int((gone & ~np.append(False, gone[:-1])).sum()), bytes(np.frombuffer(r, np.uint8)[~gone[:-1]])))
    return out


def test_suffix_rows_without_and_with_repeated_ids(spark):
    shared = passage(21, 90)
    texts = [shared + " one", shared + " two", shared + " three", "x " + shared, "x " + shared, "plain", None]
    ids = [None, None, 5, 5, 5, 5, None]
    docs = spark.createDataFrame([(i, t, "k", 3) for i, t in zip(ids, texts)], "doc_id long, text string, kept_text string, mark long").repartition(3)
    got = suffix.deduplicated(docs)
    assert got.columns == docs.columns and {(r.kept_text, r.mark) for r in got.collect()} == {("k", 3)}
    want = [None if t is None else x[2].decode() for t, x in zip(texts, brute_removed([(t or "").encode() for t in texts]))]
    assert sorted(map(str, ((r.doc_id, r.text) for r in got.collect()))) == sorted(map(str, zip(ids, want)))


def test_pipeline(spark, sf):
    import corpus_pipeline

    docs = corpus_pipeline.table(spark, sf, "documents")
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = corpus_pipeline.materialize(stage(spark, docs, sf), "stage")
        assert docs.columns == columns and 0 < docs.count()
    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert pieces.select("doc_id").distinct().count() == docs.select("doc_id").distinct().count()
