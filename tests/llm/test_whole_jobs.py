"""Cases that a bounded form of an operator gets wrong."""

import hashlib
import re

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from paretoscope import catalog
from paretoscope.llm import jaccard, language, mixing, packing, quality_rules, sql, suffix, url_filters, weak_labels
from paretoscope.operators import relational


def test_components_of_a_chain_of_versions(spark):
    rng = np.random.default_rng(5)
    fresh = iter(f"w{i}" for i in range(10_000))
    now = [next(fresh) for _ in range(60)]
    texts = []
    for _ in range(1000):
        texts.append(" ".join(now))
        now[int(rng.integers(5, 55))] = next(fresh)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    got = {(r.n_shingles, r.component_id) for r in jaccard.similar_components(docs).select("n_shingles", "component_id").collect()}
    assert got == {(56, 0)}


def test_long_runs_that_rise_or_fall_after_the_string(spark):
    rng = np.random.default_rng(6)
    prose = lambda n: "".join(rng.choice(list("abcdefgh "), n))
    texts = []
    for head, run in (("e", 420), ("zyxe", 399), ("q" * 3 + "e", 396), ("zyxwvutsrqponmlkjihgfe", 380), ("zyxwe", 368), ("me", 398)):
        texts += [prose(30) + head + "-" * run + after + prose(40) for after in ("Text", "\n", "Text", "\nmore")]
    raws = [t.encode() for t in texts]
    count = {}
    for r in raws:
        for i in range(len(r) - 399):
            count[r[i : i + 400]] = count.get(r[i : i + 400], 0) + 1
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    facts, marked = suffix.repeated_runs(docs)
    cut = suffix.cut_texts(docs, marked).join(facts, "mark")
    got = {r.doc_id: r.n_removed for r in cut.collect()}
    for k, r in enumerate(raws):
        gone = np.zeros(len(r), bool)
        for i in range(len(r) - 399):
            gone[i : i + 400] |= count[r[i : i + 400]] > 1
        assert got.get(k, 0) == gone.sum(), k


def test_scorer_learns_from_whole_texts(spark, monkeypatch):
    rng = np.random.default_rng(8)
    word = lambda: "".join(rng.choice(list("abcdefgh"), 5))
    text = lambda n: " ".join(word() + ("." if i % 10 == 9 else "") for i in range(n))
    rows = [text(100) for _ in range(40)] + [text(6000) + " @@{}@@" * 20 for _ in range(6)]
    df = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string").repartition(3)
    made = []
    train = weak_labels.train
    monkeypatch.setattr(weak_labels, "train", lambda *a: made.append(train(*a)) or made[-1])
    assert weak_labels.classify(df).count() == 46
    steps = weak_labels.BUCKETS - 64 + np.array([6, 12])  # log2 of 101 and of 6021 words
    late = (weak_labels.word_hashes(weak_labels.pa.array([weak_labels.shape("@@{}@@")])) % np.uint64(weak_labels.BUCKETS - 64)).astype(int)
    assert (made[0][steps] != 0).all() and (made[0][late] != 0).all()


def test_language_words_come_from_whole_texts(spark):
    texts = [("aa " * 9000 + "zz " * 9000, "x"), ("bb " * 20_000 + "yy " * 20_000, "y"), ("cc", "y"), (" ", "z")]
    df = spark.createDataFrame([(i, t, k) for i, (t, k) in enumerate(texts)], "doc_id long, text string, lang string").repartition(2)
    got = language.drawn_words(df).collect()
    n = {w: sum(bytes(r.word) == w for r in got) for w in (b"aa", b"zz", b"bb", b"yy")}
    assert all(2500 < v < 3500 for v in n.values())


def test_deep_hosts_and_categories(spark):
    entries = spark.sql("SELECT * FROM VALUES ('example.com', 'spam', DATE '2023-01-05', true), ('two.net', 'adult', DATE '2023-01-05', true), ('two.net', 'spam', DATE '2023-01-05', true), ('two.net', 'adult', DATE '2023-02-05', false) t(pattern, category, day, added)")
    rows = [("http://a.b.c.d.e.f.g.h.i.example.com/x", "2023-03-01"), ("http://" + "a." * 60 + "example.com", "2023-03-01"), ("http://two.net", "2023-02-01"), ("http://two.net", "2023-03-01"), ("http://com", "2023-03-01")]
    caps = spark.createDataFrame([(i, u, d) for i, (u, d) in enumerate(rows)], "i int, url string, fetched string").withColumn("fetched", F.to_date("fetched"))
    got = {r.i: (r.pattern, r.category) for r in url_filters.judge(caps, entries).collect()}
    assert got == {0: ("example.com", "spam"), 1: ("example.com", "spam"), 2: ("two.net", "adult"), 3: ("two.net", "spam"), 4: (None, None)}


def test_joins_and_sets_of_whole_tables(spark, tmp_path):
    spark.range(1, 8).toDF("c_custkey").write.parquet(f"{tmp_path}/customer.parquet")
    spark.createDataFrame([(k, c) for k, c in enumerate([1, 1, 2, 3, 3, 3, 9])], "o_orderkey long, o_custkey long").write.parquet(f"{tmp_path}/orders.parquet")
    for name, sql in ((k, v[1]) for k, v in relational.QUERIES.items() if re.search("_(join|all|intersect|except)$", k) and set(re.findall(r"\b(customer|orders|part|nation|events|lineitem)\b", v[1] or "")) == {"customer", "orders"} and "o_orderdate" not in v[1]):
        with duckdb.connect() as c:
            for table in ("customer", "orders"):
                c.sql(f"CREATE VIEW {table} AS SELECT * FROM '{tmp_path}/{table}.parquet/*.parquet'")
            want = c.sql(sql).fetchall()
        got = [tuple(r) for r in relational.QUERIES[name][0](spark, str(tmp_path)).collect()]
        assert sorted(map(str, got)) == sorted(map(str, want)) and want, name


def test_figure_takes_its_points_from_whole_keys(spark, tmp_path):
    spark.range(150_000, 150_200).toDF("o_orderkey").write.parquet(f"{tmp_path}/orders.parquet")
    assert catalog.CATALOG["pruning_fig5a"][0](spark, str(tmp_path)).count() > 0


def test_pipeline_keeps_rows_of_null_and_repeated_ids(spark, tmp_path):
    rng = np.random.default_rng(9)
    a, b, c, d, e = (" ".join("".join(rng.choice(list("abcdefgh"), 5)) for _ in range(100)) for _ in range(5))
    rows = [(None, a), (None, b), (None, b), (3, b + " more"), (5, c), (5, d), (5, d), (2, e), (7, d + " more")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = corpus_pipeline.near_duplicates(spark, docs, "").collect()
    assert sorted(map(str, got)) == sorted(map(str, spark.createDataFrame([(None, a), (3, b + " more"), (5, c), (5, d), (2, e)], docs.schema).collect()))
    twice = spark.createDataFrame([(None, a + " x"), (None, a + " y"), (4, b), (4, c)], docs.schema)
    cut = corpus_pipeline.passages(spark, twice, "").collect()
    assert sorted((r.doc_id or 0, r.text) for r in cut) == sorted([(0, "x"), (0, "y"), (4, b), (4, c)])


def test_em_against_a_plain_loop():
    rng = np.random.default_rng(1)
    rules = len(weak_labels.RULES)
    truth = rng.random(500) < 0.7
    votes = np.where(truth[:, None], rng.choice(3, (500, rules), p=[0.2, 0.75, 0.05]), rng.choice(3, (500, rules), p=[0.2, 0.3, 0.5]))
    codes = (votes * 3 ** np.arange(rules)).sum(1)
    patterns = dict(zip(*(x.tolist() for x in np.unique(codes, return_counts=True))))
    accuracy, good, posterior = weak_labels.estimate(patterns, rounds=25)
    table = [[[0.13, 0.85, 0.02], [0.1, 0.6, 0.3]] for _ in range(rules)]
    share = 0.8
    for _ in range(25):
        post = []
        for row in votes.tolist():
            a, b = share, 1 - share
            for k, v in enumerate(row):
                a, b = a * table[k][0][v], b * table[k][1][v]
            post.append(a / (a + b))
        was, share = share, min(max(sum(post) / len(post), 0.02), 0.98)
        for k in range(rules):
            for c in range(2):
                w = [[1.0, 2.0, 0.5], [1.0, 1.0, 1.0]][c][:]
                for row, p in zip(votes.tolist(), post):
                    w[row[k]] += p if c == 0 else 1 - p
                table[k][c] = [x / sum(w) for x in w]
        if abs(share - was) < 1e-9:
            break
    assert np.allclose(accuracy, table) and abs(good - share) < 1e-9
    assert np.allclose([posterior[c] for c in codes.tolist()], post)
    # nearly as good as knowing the labellers' true accuracies
    true = np.log(np.array([[0.2, 0.75, 0.05], [0.2, 0.3, 0.5]]))
    best = np.mean((np.log(0.7) + true[0][votes].sum(1) > np.log(0.3) + true[1][votes].sum(1)) == truth)
    assert np.mean([(posterior[c] > 0.5) == t for c, t in zip(codes.tolist(), truth)]) > best - 0.02


def test_scorer_steps_are_those_of_the_loss():
    rng = np.random.default_rng(2)
    rows = [(rng.choice(weak_labels.BUCKETS, 5, replace=False).astype(np.int32), rng.random(5).astype(np.float32), float(rng.random())) for _ in range(40)]
    weights, power = np.zeros(weak_labels.BUCKETS + 1), np.zeros(weak_labels.BUCKETS + 1)
    order = np.random.default_rng(weak_labels.SEED)
    for _ in range(weak_labels.EPOCHS):
        order.permutation(40)  # one batch: its order doesn't matter
        grad = weak_labels.DECAY * weights
        for b, v, y in rows:
            p = 1 / (1 + np.exp(-(weights[b] @ v.astype(np.float64) + weights[-1])))
            grad[b] += (p - y) * v / 40
            grad[-1] += (p - y) / 40
        power += grad * grad
        weights -= weak_labels.RATE * grad / (np.sqrt(power) + 1e-8)
    assert np.allclose(weak_labels.train(iter(rows)), weights, atol=1e-6)


def test_scorer_decides_alone(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    got = weak_labels.classify(docs).collect()
    assert len(got) == docs.count() and all(r.kept == (r.score >= weak_labels.THRESHOLD) for r in got) and 0 < sum(r.kept for r in got) < len(got)


def test_dual_against_bisection(spark):
    rng = np.random.default_rng(3)
    sizes = [(i, f"s{i % 3}", int(rng.integers(0, 900))) for i in range(600)]
    df = spark.createDataFrame(sizes, "doc_id long, source string, size long")
    mix = {r.source: r for r in mixing.fit(df).collect()}
    for source, r in mix.items():
        own = np.array([n for _, s, n in sizes if s == source and n], float)
        assert r.source_size == own.sum() and abs(r.scale - np.log1p((own).mean())) < 1e-9
        tilt = np.log1p(own) / r.scale
        low, high = -200.0, 200.0
        for _ in range(200):
            mid = (low + high) / 2
            low, high = (mid, high) if (own * 2 / (1 + np.exp(-mid * tilt))).sum() < r.target else (low, mid)
        assert r.full or abs(r.theta - low) < 1e-3
        # the solution's entropy beats that of other rates with the same total
        if not r.full:
            p = 1 / (1 + np.exp(-r.theta * tilt))
            entropy = lambda q: (own / tilt * -(q * np.log(q) + (1 - q) * np.log(1 - q))).sum()
            i, j = 0, 1
            for step in (1e-3, -1e-3):
                q = p.copy()
                q[i] += step / own[i]
                q[j] -= step / own[j]
                assert entropy(q) <= entropy(p) + 1e-12


def test_word_pieces_end_at_characters():
    for word in ("é" * 40, "日本語" * 20, "a" * 60, "x" + "é" * 30, ""):
        pieces = language.bits(word.encode())
        assert b"".join(pieces) == word.encode() and all(len(p) <= language.LONGEST for p in pieces)
        assert all(p.decode() for p in pieces)


def test_ids_of_odd_texts_and_of_other_vocabularies():
    from paretoscope import _tokenizer_assets
    from tokenizers import Tokenizer

    texts = [
        "abc<|endoftext|>DEF", "<|ENDOFTEXT|> x", "it's don't we'll O'Neil x.'s a.'tb", "İstanbul ΣΑΣ Σ ǅ straße ŉ", "áb é. 가 한국어", "K Å Ω½ Ⅷ ٣ १२",
        "a,b.c!d?e(f)g[h]{i}|j~k`l@m#n$o%p^q&r*s_t+u=v/w\\x:y;z<a>b\"c-d", "x̸< a≮b", "\u200b zero\u200dw", "ﬁ ﬀ Ǆ", "a\x00b\x1fc\x85d", "", None, "ª º ᵃ ʰ",
    ]
    for name in ("word_bpe_49k.json", "byte_bpe_50k.json"):
        path = _tokenizer_assets.path(name)
        own = packing.WordTokenizer(path)
        assert own.fast == (name[0] == "w")
        ids, per = own.of_texts(packing.pa.array(texts))
        want = [[*Tokenizer.from_file(path).encode(t or "", add_special_tokens=False).ids, 0] for t in texts]
        assert [x.tolist() for x in np.split(ids, np.cumsum(per)[:-1])] == want


def test_long_texts_have_no_false_repeats(spark):
    text = " ".join(f"w{i}" for i in range(300_000))
    docs = spark.createDataFrame([(0, text), (1, text + " w5 w6 w7")], "doc_id long, text string")
    got = {r.doc_id: (r.n_words, r.n_repeat_words) for r in quality_rules.apply_rules(docs).collect()}
    assert got == {0: (300_000, 0), 1: (300_003, 6)}


def test_addresses_and_late_captures(spark):
    entries = spark.sql("SELECT * FROM VALUES ('[::1]', 'spam', DATE '2023-01-05', true), ('0.1', 'spam', DATE '2023-01-05', true), ('late.com', 'adult', DATE '2023-01-05', true) t(pattern, category, day, added)")
    rows = [("http://[::1]/x", "2023-03-01"), ("http://10.0.0.1/x", "2023-03-01"), ("http://late.com", "2099-03-01"), ("http://late.com", "2022-03-01"), ("http://u@[::1]:8080", "2023-03-01")]
    caps = spark.createDataFrame([(i, u, d) for i, (u, d) in enumerate(rows)], "i int, url string, fetched string").withColumn("fetched", F.to_date("fetched"))
    got = {r.i: (r.host, r.pattern) for r in url_filters.judge(caps, entries).collect()}
    assert got == {0: ("[::1]", "[::1]"), 1: ("10.0.0.1", None), 2: ("late.com", "late.com"), 3: ("late.com", None), 4: ("[::1]", "[::1]")}
    assert not any(r.blocked for r in url_filters.judge(caps.withColumn("fetched", F.lit(None).cast("date")), entries).collect())


def plain_pipeline(rows):
    """The first three stages by brute force: (doc_id, text, source, n) of what each leaves."""
    words = lambda t: re.findall(r"[^\x20\x09-\x0D]+", t or "")
    with duckdb.connect() as c:
        c.execute("CREATE TABLE d (doc_id BIGINT, text VARCHAR)")
        c.executemany("INSERT INTO d VALUES (?, ?)", [(i, r[1]) for i, r in enumerate(rows)])
        kept = {r[0] for r in c.sql(sql.quality_rules_sql("d")).fetchall() if r[-1]}

    def failing(line):
        ink, n = sum(map(len, words(line))), len(words(line))
        count = lambda chars: sum(line.count(x) for x in chars)
        marks = count(quality_rules.NAVIGATION)
        bad = count(quality_rules.SYMBOLS) * 100 > ink * 8 or marks >= 3 and marks * 3 >= n or line.count("!") * 100 > n * 30 or not any(c.isalpha() for c in line)
        bad = bad or re.search("[.,;:!?]{2}", line) and count(".,;:!?") * 100 > n * 150
        return ink > 0 and (bad or len(line) <= 120 and any(p in line.lower() for p in quality_rules.BOILERPLATE))

    first = [(d, "\n".join(x for x in t.split("\n") if not failing(x)), *rest) for i, (d, t, *rest) in enumerate(rows) if i in kept]
    sets = []
    for r in first:
        w = words(re.sub("[A-Z]", lambda m: m[0].lower(), r[1]))
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))})
    label = list(range(len(first)))
    for _ in first:
        for i, x in enumerate(sets):
            for j, y in enumerate(sets):
                if 100 * len(x & y) >= 80 * len(x | y):
                    label[i] = label[j] = min(label[i], label[j])
    second = []
    for k in set(label):
        group = [r for r, own in zip(first, label) if own == k]
        second.append(min(group, key=lambda r: (r[0] is None, r[0] or 0)))
    raws = [r[1].encode() for r in second]
    count = {}
    for r in raws:
        for i in range(len(r) - 399):
            count[r[i : i + 400]] = count.get(r[i : i + 400], 0) + 1
    third = []
    for r, raw in zip(second, raws):
        gone = np.zeros(len(raw), bool)
        for i in range(len(raw) - 399):
            gone[i : i + 400] |= count[raw[i : i + 400]] > 1
        text = np.frombuffer(raw, np.uint8)[~gone].tobytes().decode("utf-8", "ignore")
        if words(text):
            third.append((r[0], text, *r[2:]))
    return first, second, third


def test_pipeline_against_brute_force(spark):
    rng = np.random.default_rng(11)
    prose = lambda n: " ".join("".join(rng.choice(list("abcdefghé"), 5)) for _ in range(n))
    base, shared, long = prose(120), prose(90), prose(9000)
    near = base.split()
    near[7], near[60] = "changed", "other"
    texts = [
        (0, base), (1, base), (2, " ".join(near)), (2, prose(80)), (None, prose(90)), (None, base + " end"), (3, shared + " " + prose(300)), (4, prose(300) + " " + shared), (5, long), (6, long + " more"),
        (7, None), (8, ""), (9, "one two"), (10, "hot words! " * 60), (11, prose(70) + "\nclick here to subscribe to us\n" + prose(20) + "\n--- 12 ---\nso ... it ,, goes ;;; on !!\nTous droits x\n" + prose(9)), (12, prose(60) + "\n" + "Home | News | Sport | Mail\n" * 40), (13, prose(75)), (13, prose(75)),
        *((20 + i, prose(int(rng.integers(55, 200)))) for i in range(30)),
    ]
    rows = [(d, t, ("a", None, "b")[i % 3], i, f"k{i}", "w", 0.5, "x") for i, (d, t) in enumerate(texts)]
    schema = "doc_id long, text string, source string, n_words long, kept string, clean_text string, rate double, kept_text string"
    docs = spark.createDataFrame(rows, schema).repartition(3)
    left = [tuple(r) for r in rows]
    for want, (name, stage) in zip(plain_pipeline(left), corpus_pipeline.STAGES):
        docs = corpus_pipeline.materialize(stage(spark, docs, ""), "stage")
        assert docs.columns == schema.replace(",", "").split()[::2], name
        got = [tuple(r) for r in docs.collect()]
        keep = slice(None) if name != "n-gram Jaccard join" else slice(0, 2)  # copies of one id differ in the other columns only
        assert sorted(map(str, (r[keep] for r in got))) == sorted(map(str, (r[keep] for r in want))), name
    docs = corpus_pipeline.materialize(corpus_pipeline.STAGES[3][1](spark, docs, ""), "stage")
    taken = [tuple(r) for r in docs.collect()]
    times = {r: taken.count(r) for r in got}
    assert set(taken) <= set(got) and sum(times.values()) == len(taken) and max(times.values()) <= 2
    size = lambda r: len(re.findall(r"[^\x20\x09-\x0D]+", r[1]))
    of = {s: sum(size(r) for r in got if r[2] == s) for s in ("a", "b", None)}
    targets = {r.source: r.target for r in mixing.targets(spark.createDataFrame([(s, n) for s, n in of.items()], "source string, size long")).collect()}
    for s in of:
        assert abs(sum(size(r) for r in taken if r[2] == s) - targets[s]) <= max(size(r) for r in got if r[2] == s)
    pieces = corpus_pipeline.STAGES[4][1](spark, docs, "").collect()
    ids, per = packing.tokenizer_of(packing.default_tokenizer()).of_texts(packing.pa.array([r[1] for r in taken]))
    assert sum(p.length for p in pieces) == per.sum() and len(pieces) == sum(-(-n // packing.MAX_LEN) for n in per.tolist())


def test_pipeline_of_an_empty_table(spark):
    docs = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    for name, stage in corpus_pipeline.STAGES:
        docs = corpus_pipeline.materialize(stage(spark, docs, ""), "stage")
        assert docs.count() == 0, name


def without_repeats(texts):
    """Texts without what repeated strings of 400 bytes, or of 50 words, cover, by counting all of them."""
    raws = [t.encode() for t in texts]
    places = [[m.span() for m in re.finditer(rb"[^\x20\x09-\x0D]+", r)] for r in raws]
    words = [[r[a:b] for a, b in p] for r, p in zip(raws, places)]
    count, out = {}, []
    for r, w in zip(raws, words):
        for s in [r[i : i + 400] for i in range(len(r) - 399)] + [tuple(w[i : i + 50]) for i in range(len(w) - 49)]:
            count[s] = count.get(s, 0) + 1
    for r, w, p in zip(raws, words, places):
        gone = np.zeros(len(r), bool)
        for i in range(len(r) - 399):
            gone[i : i + 400] |= count[r[i : i + 400]] > 1
        for i in range(len(w) - 49):
            gone[p[i][0] : p[i + 49][1]] |= count[tuple(w[i : i + 50])] > 1
        out.append(np.frombuffer(r, np.uint8)[~gone].tobytes().decode("utf-8", "ignore"))
    return out


@pytest.mark.parametrize("block, most", [(16_384, 60_000), (0.4, 60_000), (16_384, 60), (2, 40)])
def test_pipeline_removes_passages_of_over_50_words(spark, monkeypatch, block, most):
    rng = np.random.default_rng(12)
    prose = lambda n, least=2: [("é" if x % 9 == 0 else "") + "".join(rng.choice(list("abcdefgh"), least + x % 4)) for x in rng.integers(0, 99, n)]
    short, long, wide, few = prose(55), prose(49), prose(120), prose(45, 9)
    assert len(" ".join(short).encode()) < 400 and len(" ".join(long).encode()) < 400 < len(" ".join(few).encode())
    texts = [" ".join(prose(30) + short + prose(20)) for _ in range(3)]
    texts += [" ".join(prose(30)) + "\n\n" + "\n".join(short) + "\t" + " ".join(prose(5)), "\n " + "  ".join(short[:52]) + " "]
    texts += [" ".join(prose(10) + x + prose(10)) for x in (long, long, few, few, wide, wide[:70], wide[60:], wide[40:95])]
    texts += [" ".join(short)] * 2 + [" ".join(prose(80)), "da " * 75, "da\n" * 75, "", " \n"]
    monkeypatch.setattr(suffix, "BLOCK", block)
    monkeypatch.setattr(suffix, "SORTED", most)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    want = without_repeats(texts)
    assert want[5] == texts[5] and all(" ".join(short) not in " ".join(t.split()) for t in want)
    got = {r.doc_id: r.text for r in suffix.deduplicated(docs, words=True).collect()}
    assert {k: " ".join(t.split()) for k, t in got.items()} == {k: " ".join(t.split()) for k, t in enumerate(want)}
    kept = {r.doc_id: r.text for r in corpus_pipeline.passages(spark, docs, "").collect()}
    assert kept == {k: t for k, t in got.items() if t.split()}


@pytest.mark.parametrize("room", [1_000_000, 3_000])
def test_op10_tells_passages_of_over_50_words(spark, tmp_path, monkeypatch, room):
    monkeypatch.setattr(suffix, "ROOM", room)
    rng = np.random.default_rng(14)
    prose = lambda n, least=2: ["".join(rng.choice(list("abcdefgh"), least + x % 4)) for x in rng.integers(0, 99, n)]
    short, long = prose(60), prose(55, 9)
    assert len(" ".join(short)) < 400 < len(" ".join(long))
    texts = [" ".join(prose(30) + x + prose(20)) for x in (short, short, long, long)] + [" ".join(prose(20)) + "\n" + "\n ".join(short)]
    texts += [" ".join(short)] * 2 + [" ".join(long + prose(30, 9))] * 2 + [" ".join(prose(90)), " ".join(prose(12)) + " \n é", "", None]
    rows = [*enumerate(texts), (None, texts[0]), (0, texts[1]), (0, texts[1])]
    spark.createDataFrame(rows, "doc_id long, text string").repartition(3).write.parquet(f"{tmp_path}/documents.parquet")
    found = suffix.op10(spark, str(tmp_path))
    got = found.collect()
    assert found.columns == ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "has_repeats", "n_passages", "text"]
    raws = [(t or "").encode() for _, t in rows]
    count, want = {}, []
    for r in raws:
        for i in range(len(r) - 399):
            count[r[i : i + 400]] = count.get(r[i : i + 400], 0) + 1
    for (k, t), r, left in zip(rows, raws, without_repeats([t or "" for _, t in rows])):
        gone = np.zeros(len(r), bool)
        for i in range(len(r) - 399):
            gone[i : i + 400] |= count[r[i : i + 400]] > 1
        kept = np.frombuffer(r, np.uint8)[~gone].tobytes()
        spans = int((gone & ~np.append(False, gone[:-1])).sum()) if len(r) else 0
        want.append((k, len(r), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest(), bool(gone.any()), None if t is None else left))
    assert sorted(map(str, ((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256, r.has_repeats, r.text) for r in got))) == sorted(map(str, want))
    assert {r.doc_id: r.n_passages for r in got if r.doc_id} == {k: int(k < 9) for k in range(1, len(texts))}


class Dealt:
    """Stands for a table of runs that is dealt already: gives the function that a task runs."""

    columns = sparkSession = conf = property(lambda self: self)
    get = staticmethod(lambda name: "1")
    repartition = sortWithinPartitions = lambda self, *_: self
    mapInArrow = staticmethod(lambda func, kinds: func)


def runs_of(rows):
    """A batch of (key, part, parts, mark, first, text)."""
    key, part, parts, mark, first, text = zip(*rows)
    starts = [len(t) - suffix.LENGTH + 1 for t in text]
    kinds = {"key": pa.int64(), "part": pa.int32(), "parts": pa.int32(), "mark": pa.int64(), "first": pa.int64(), "starts": pa.int32(), "text": pa.binary()}
    return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip((key, part, parts, mark, first, starts, text), kinds.values())], list(kinds))


def test_op10_sorts_runs_of_one_text_once(monkeypatch):
    rng = np.random.default_rng(15)
    text, other = (rng.choice(np.frombuffer(b"abcdefgh ", np.uint8), 450).tobytes() for _ in range(2))
    longer = b"xy" + text + b"z"
    sorted_starts = []
    order = suffix.two_stage
    monkeypatch.setattr(suffix, "two_stage", lambda data, starts: sorted_starts.append(len(starts)) or order(data, starts))
    rows = [(1, 0, 1, k, 10 * k, text) for k in range(40)] + [(1, 0, 1, 40, 7, longer), (2, 0, 1, 41, 0, other), (2, 0, 1, 42, 5, other[:420]), (2, 0, 1, 41, 900, other)]
    whole = runs_of(rows)
    got = []
    for out in suffix.repeated(Dealt())(iter([whole.slice(k, 9) for k in range(0, len(rows), 9)])):
        got += [tuple(r.values()) for r in out.to_pylist()]
    want = [(k, 10 * k, 10 * k + 50, None, None) for k in range(40)] + [(40, 9, 59, None, None), (41, 0, 50, None, None), (42, 5, 25, None, None), (41, 900, 950, None, None)]
    assert sorted(got) == sorted(want)
    assert sum(sorted_starts) == 51 + 54 + 51 + 21  # 41 runs of text or around it made 2,094 starts before


@pytest.mark.parametrize("most, room, step", [(60_000, 1_000_000, 7), (120, 1_000_000, 1), (60_000, 1_500, 5), (1, 1, 50)])
def test_portions_hold_whole_parts_of_keys(most, room, step):
    rng = np.random.default_rng(16)
    texts = [rng.choice(np.frombuffer(b"abcdefgh ", np.uint8), 400 + 15 * k).tobytes() for k in range(4)]
    rows = [(key, part, 3, 100 * key + k, k, texts[int(rng.integers(0, 4))]) for key in range(8) for part in range(3) for k in range(int(rng.integers(1, 9)))]
    rows += [(9, 0, 1, 900, 0, texts[0]), *((10, 0, 1, k, 0, texts[1]) for k in range(30)), (11, 0, 1, 1, 1, texts[1])]
    whole = runs_of(rows)
    met, sizes = [], []
    for part, one, kind in suffix.portions(iter([whole.slice(k, step) for k in range(0, len(rows), step)]), most, room):
        found = part.to_pylist()
        texts_of = [found[i]["text"] for i in one.tolist()]
        assert len(set(texts_of)) == len(texts_of) and [texts_of[k] for k in kind.tolist()] == [r["text"] for r in found]
        assert len({(r["key"], r["part"]) for r in found}) == 1 or (sum(len(t) - 399 for t in texts_of) <= most and sum(map(len, texts_of)) <= room)
        met.append({(r["key"], r["part"]) for r in found})
        sizes.append(len(found))
    alone = [r for r in rows if r[2] == 1 and r[0] in (9, 11)]  # parts of one run may be left out
    assert len(rows) - len(alone) <= sum(sizes) <= len(rows) and len(set().union(*met)) == sum(map(len, met))


@pytest.mark.parametrize("width, least", [(301, 1), (35, 4), (5, 300), (2, 3)])
def test_window_minima_take_the_first_of_the_least(width, least):
    rng = np.random.default_rng(width)
    for n in (width, width + 1, 3 * width, 1_000 + width):
        values = rng.integers(0, least + 1, n).astype(np.uint64) << np.uint64(40)
        values[rng.integers(0, n, n // 4)] = np.uint64(2**64 - 1)
        low, place = suffix.window_minima(values, width)
        want = [i + int(values[i : i + width].argmin()) for i in range(n - width + 1)]
        assert place.tolist() == want and low.tolist() == values[want].tolist()
