"""Relational operators that build a skyline's inputs and consume its results, each with SQL for the same rows.

Sums are of cents as integers, which don't depend on the order of rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

PRICE = "CAST(ROUND(l_extendedprice * 100) AS BIGINT)"
TOTAL = "CAST(ROUND(o_totalprice * 100) AS BIGINT)"


def t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def day(c: str):
    return F.date_format(F.to_date(c), "yyyy-MM-dd")


def _hinted(hint: str):
    def run(s, d):
        p = t(s, d, "part").select("p_partkey", "p_brand")
        li = t(s, d, "lineitem").select("l_partkey", F.expr(PRICE).alias("price"))
        # part grows with the data: a broadcast is left to Spark's size check unless asked for by name
        return li.join(p.hint(hint), li.l_partkey == p.p_partkey).groupBy("p_brand").agg(F.sum("price").alias("price"), F.count("*").alias("n"))

    return run


_JOIN_SQL = f"SELECT p_brand, SUM({PRICE})::BIGINT AS price, COUNT(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand"


def _outer(how: str):
    def run(s, d):
        c = t(s, d, "customer").select("c_custkey")
        o = t(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"))
        return c.join(o, c.c_custkey == o.o_custkey, how).select("c_custkey", *(["n"] if how not in ("left_semi", "left_anti") else []))

    return run


def _outer_sql(kind: str) -> str:
    return f"SELECT c_custkey, n FROM customer {kind} JOIN (SELECT o_custkey, COUNT(*) AS n FROM orders GROUP BY o_custkey) o ON c_custkey = o_custkey"


def as_of(left: DataFrame, right: DataFrame, key: str, lt: str, rt: str, value: str) -> DataFrame:
    """left with the value of right's last row of the same key at or before its time, by one sort of both."""
    a = left.withColumn("__t", F.col(lt)).withColumn("__side", F.lit(1)).withColumn("__v", F.lit(None).cast(right.schema[value].dataType))
    b = right.select(key, F.col(rt).alias("__t"), F.lit(0).alias("__side"), F.col(value).alias("__v"))
    last = F.last("__v", ignorenulls=True).over(W.partitionBy(key).orderBy("__t", "__side", "__v").rowsBetween(W.unboundedPreceding, 0))
    return a.unionByName(b, allowMissingColumns=True).withColumn(value, last).where("__side = 1").drop("__t", "__side", "__v")


def range_join(left: DataFrame, right: DataFrame, x: str, low: str, high: str, width: float) -> DataFrame:
    """left rows with right's whose range [low, high) holds x: ranges are laid out over buckets, which are joined on."""
    a = left.withColumn("__b", F.floor(F.col(x) / width))
    b = right.withColumn("__b", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return a.join(b, "__b").where((F.col(x) >= F.col(low)) & (F.col(x) < F.col(high))).drop("__b")


def _as_of(s, d):
    o = t(s, d, "orders").select("o_custkey", "o_orderkey", F.to_date("o_orderdate").alias("od"))
    last = o.groupBy("o_custkey", "od").agg(F.max("o_orderkey").alias("last_order")).withColumnRenamed("o_custkey", "k")
    q = t(s, d, "customer").select(F.col("c_custkey").alias("k"), F.expr("date_add(DATE '1995-01-01', CAST(c_custkey % 1000 AS INT))").alias("asked"))
    return as_of(q, last, "k", "asked", "od", "last_order").select("k", F.date_format("asked", "yyyy-MM-dd").alias("asked"), "last_order")


_AS_OF_SQL = """
WITH q AS (SELECT c_custkey AS k, DATE '1995-01-01' + (c_custkey % 1000)::INT AS asked FROM customer),
l AS (SELECT o_custkey AS k, CAST(o_orderdate AS DATE) AS od, max(o_orderkey) AS last_order FROM orders GROUP BY 1, 2)
SELECT q.k, strftime(asked, '%Y-%m-%d') AS asked, last_order FROM q ASOF LEFT JOIN l ON q.k = l.k AND q.asked >= l.od"""


def _bands(s, d):
    bands = s.range(10).select(F.col("id").alias("band"), (F.col("id") * 200).alias("low"), (F.col("id") * 200 + 350).alias("high"))
    return range_join(t(s, d, "part").select("p_partkey", "p_retailprice"), bands, "p_retailprice", "low", "high", 500).groupBy("band").agg(F.count("*").alias("n"))


_BANDS_SQL = "SELECT band, COUNT(*) AS n FROM part JOIN (SELECT i AS band, i * 200 AS low, i * 200 + 350 AS high FROM range(10) r(i)) ON p_retailprice >= low AND p_retailprice < high GROUP BY band"


def _interval(s, d):
    e = t(s, d, "events").select("event_id", "user_id", F.col("ts").alias("at"))
    o = e.select(F.col("event_id").alias("other"), "user_id", F.col("at").alias("then"))
    return e.join(o, "user_id").where("event_id < other AND at - then BETWEEN INTERVAL '-1' HOUR AND INTERVAL '1' HOUR").groupBy("user_id").agg(F.count("*").alias("pairs"))


_INTERVAL_SQL = "SELECT a.user_id, COUNT(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND a.ts - b.ts BETWEEN INTERVAL '-1 hour' AND INTERVAL '1 hour' GROUP BY a.user_id"


def _lateral(s, d):
    return s.sql("SELECT n_name, s_suppkey, s_acctbal FROM {nation} n, LATERAL (SELECT s_suppkey, s_acctbal FROM {supplier} WHERE s_nationkey = n_nationkey ORDER BY s_acctbal DESC, s_suppkey LIMIT 1)", nation=t(s, d, "nation"), supplier=t(s, d, "supplier"))


_LATERAL_SQL = "SELECT n_name, s_suppkey, s_acctbal FROM nation n, LATERAL (SELECT s_suppkey, s_acctbal FROM supplier WHERE s_nationkey = n_nationkey ORDER BY s_acctbal DESC, s_suppkey LIMIT 1)"


def _sets(kind: str):
    def run(s, d):
        return getattr(t(s, d, "customer").select(F.col("c_custkey").alias("custkey")), kind)(t(s, d, "orders").select("o_custkey"))

    return run


def _sets_sql(op: str) -> str:
    return f"SELECT c_custkey AS custkey FROM customer {op} SELECT o_custkey FROM orders"


def _grouped(kind: str):
    def run(s, d):
        li = t(s, d, "lineitem").select("l_returnflag", "l_linestatus", F.expr(PRICE).alias("price"))
        if kind == "grouping_sets":
            return s.sql("SELECT l_returnflag, l_linestatus, SUM(price) AS price FROM {li} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())", li=li)
        return getattr(li, kind)("l_returnflag", "l_linestatus").agg(F.sum("price").alias("price"))

    return run


def _grouped_sql(how: str) -> str:
    return f"SELECT l_returnflag, l_linestatus, SUM({PRICE})::BIGINT AS price FROM lineitem GROUP BY {how}"


def _ranks(s, d):
    w = W.partitionBy("p_brand").orderBy("p_size", "p_partkey")
    v = W.partitionBy("p_brand").orderBy("p_size")
    return t(s, d, "part").select("p_partkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("tile"), F.round(F.percent_rank().over(v), 9).alias("pr"))


_RANKS_SQL = """SELECT p_partkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS tile, round(percent_rank() OVER v, 9) AS pr
FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size, p_partkey), v AS (PARTITION BY p_brand ORDER BY p_size)"""


def _shifts(s, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    whole = w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return t(s, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"), F.first("event_id").over(whole).alias("first"), F.last("event_id").over(whole).alias("last"), F.nth_value("event_id", 2).over(whole).alias("second"))


_SHIFTS_SQL = """SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, first_value(event_id) OVER a AS first, last_value(event_id) OVER a AS last, nth_value(event_id, 2) OVER a AS second
FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id), a AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"""


def _frames(s, d):
    o = t(s, d, "orders").select("o_orderkey", "o_custkey", F.expr(TOTAL).alias("total"), F.datediff(F.to_date("o_orderdate"), F.lit("1990-01-01")).cast("bigint").alias("dd"))
    rows = W.partitionBy("o_custkey").orderBy("dd", "o_orderkey").rowsBetween(-2, 0)
    span = W.partitionBy("o_custkey").orderBy("dd").rangeBetween(-90, 0)
    return o.select("o_orderkey", F.sum("total").over(rows).alias("last3"), F.sum("total").over(span).alias("last90"))


_FRAMES_SQL = f"""SELECT o_orderkey, (SUM(total) OVER (PARTITION BY o_custkey ORDER BY dd, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW))::BIGINT AS last3,
(SUM(total) OVER (PARTITION BY o_custkey ORDER BY dd RANGE BETWEEN 90 PRECEDING AND CURRENT ROW))::BIGINT AS last90
FROM (SELECT o_orderkey, o_custkey, {TOTAL} AS total, date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS dd FROM orders)"""


def _top(s, d):
    return t(s, d, "part").select("p_partkey", (F.col("p_size") * 1000 + F.col("p_partkey")).cast("bigint").alias("score")).orderBy("score", "p_partkey").limit(25)


def _math(s, d):
    x = F.col("p_size").cast("double")
    return t(s, d, "part").select("p_partkey", F.round(F.sqrt(x), 9).alias("a"), F.round(F.atan2(x, F.lit(3.0)), 9).alias("b"), F.round(F.tan(x / 100), 9).alias("c"), F.round(F.log1p(x), 9).alias("e"), F.greatest(x, F.lit(25.0)).alias("f"), F.round(F.pow(x, F.lit(1.5)), 6).alias("g"))


_MATH_SQL = "SELECT p_partkey, round(sqrt(x), 9) AS a, round(atan2(x, 3), 9) AS b, round(tan(x / 100), 9) AS c, round(ln(1 + x), 9) AS e, greatest(x, 25.0::DOUBLE) AS f, round(pow(x, 1.5), 6) AS g FROM (SELECT p_partkey, p_size::DOUBLE AS x FROM part)"


def _strings(s, d):
    return t(s, d, "pages").select("page_id", F.length("html").alias("n"), F.regexp_extract("url", r"://([^/]+)", 1).alias("host"), F.size(F.split("url", "/")).alias("parts"), F.concat(F.lower(F.substring("url", 1, 5)), F.lit("!")).alias("head"))


_STRINGS_SQL = "SELECT page_id, length(html) AS n, regexp_extract(url, '://([^/]+)', 1) AS host, len(string_split(url, '/')) AS parts, lower(substr(url, 1, 5)) || '!' AS head FROM pages"


def _dates(s, d):
    o = F.to_date("o_orderdate")
    return t(s, d, "orders").select("o_orderkey", F.datediff(o, F.lit("1990-01-01")).alias("days"), F.date_format(F.trunc(o, "month"), "yyyy-MM-dd").alias("month"), F.date_format(F.add_months(o, 2), "yyyy-MM-dd").alias("later"), F.year(o).alias("y"))


_DATES_SQL = "SELECT o_orderkey, date_diff('day', DATE '1990-01-01', o) AS days, strftime(date_trunc('month', o), '%Y-%m-%d') AS month, strftime(o + INTERVAL 2 MONTH, '%Y-%m-%d') AS later, year(o) AS y FROM (SELECT o_orderkey, CAST(o_orderdate AS DATE) AS o FROM orders)"


def _arrays(s, d):
    e = F.col("embedding")
    return t(s, d, "embeddings").select("vec_id", F.element_at(e, 1).cast("double").alias("a"), F.size(F.filter(e, lambda x: x > 0)).alias("pos"), F.array_min(F.slice(e, 1, 8)).cast("double").alias("least"), F.exists(e, lambda x: x > 2).alias("big"))


_ARRAYS_SQL = "SELECT vec_id, embedding[1]::DOUBLE AS a, len(list_filter(embedding, lambda x: x > 0)) AS pos, list_min(embedding[1:8])::DOUBLE AS least, len(list_filter(embedding, lambda x: x > 2)) > 0 AS big FROM embeddings"


def _pivot(s, d):
    return t(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["O", "F"]).agg(F.count(F.lit(1))).select("l_returnflag", F.coalesce("O", F.lit(0)).alias("open"), F.coalesce("F", F.lit(0)).alias("final"))


def _kll(s, d):
    """Rank error of a sketch's quantiles, in thousandths, against the column's exact ranks: at most 20."""
    o = t(s, d, "orders").select("o_totalprice")
    cuts = o.agg(F.expr("kll_sketch_agg_double(o_totalprice)").alias("k")).select(F.explode(F.array(*[F.struct(F.lit(q).alias("q"), F.expr(f"kll_sketch_get_quantile_double(k, {q}D)").alias("cut")) for q in (0.1, 0.25, 0.5, 0.75, 0.9)])).alias("x")).select("x.q", "x.cut")
    ranked = o.join(F.broadcast(cuts), F.lit(True)).groupBy("q").agg(F.avg((F.col("o_totalprice") <= F.col("cut")).cast("double")).alias("r"))  # five cuts
    return ranked.select("q", (F.abs(F.col("r") - F.col("q")) <= 0.02).alias("close"))


def _cross(s, d):
    """Every nation with every region, both of fixed size."""
    return t(s, d, "nation").select("n_name", "n_regionkey").crossJoin(t(s, d, "region").select("r_regionkey", "r_name")).select("n_name", "r_name", (F.col("n_regionkey") == F.col("r_regionkey")).alias("own"))


def _sliding(s, d):
    e = t(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("ts", "2 days", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def _sessions(s, d):
    e = t(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


_SESSIONS_SQL = """WITH e AS (SELECT user_id, ts, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= INTERVAL 6 HOUR AS gap FROM events),
g AS (SELECT user_id, SUM(CASE WHEN gap THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS k FROM e),
c AS (SELECT user_id, k, COUNT(*) AS n FROM g GROUP BY 1, 2)
SELECT user_id, COUNT(*) AS sessions, max(n) AS longest FROM c GROUP BY user_id"""


def _tumbling(s, d):
    return t(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


QUERIES = {
    "op_scan_constrained": (lambda s, d: t(s, d, "lineitem").where("l_quantity BETWEEN 5 AND 10 AND l_returnflag IN ('A', 'R')").select("l_orderkey", "l_linenumber", "l_quantity"), "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity BETWEEN 5 AND 10 AND l_returnflag IN ('A', 'R')"),
    "op_case_null": (lambda s, d: t(s, d, "customer").select("c_custkey", F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal").isNull(), "none").otherwise("fine").alias("state"), F.coalesce("c_acctbal", F.lit(0.0)).alias("bal")), "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal IS NULL THEN 'none' ELSE 'fine' END AS state, coalesce(c_acctbal, 0.0) AS bal FROM customer"),
    **{f"op_join_{h}": (_hinted(h), _JOIN_SQL) for h in ("shuffle_hash", "merge", "broadcast")},
    "op_as_of_join": (_as_of, _AS_OF_SQL),
    "op_range_join": (_bands, _BANDS_SQL),
    "op_interval_join": (_interval, _INTERVAL_SQL),
    "op_lateral_join": (_lateral, _LATERAL_SQL),
    "op_hash_aggregate": (lambda s, d: t(s, d, "lineitem").groupBy("l_suppkey").agg(F.sum(F.expr(PRICE)).alias("price"), F.min("l_quantity").alias("q"), F.count("*").alias("n")), f"SELECT l_suppkey, SUM({PRICE})::BIGINT AS price, min(l_quantity) AS q, COUNT(*) AS n FROM lineitem GROUP BY l_suppkey"),
    "op_distinct": (lambda s, d: t(s, d, "orders").agg(F.countDistinct("o_custkey").alias("n"), F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY o_totalprice)").alias("mid")), "SELECT COUNT(DISTINCT o_custkey) AS n, quantile_disc(o_totalprice, 0.5) AS mid FROM orders"),
    "op_approx_distinct": (lambda s, d: t(s, d, "orders").agg(F.approx_count_distinct("o_custkey").alias("n"), F.percentile_approx("o_totalprice", 0.5).alias("mid"), F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(o_totalprice), 0.5)").alias("kll")), None),
    "op_rollup": (_grouped("rollup"), _grouped_sql("ROLLUP (l_returnflag, l_linestatus)")),
    "op_cube": (_grouped("cube"), _grouped_sql("CUBE (l_returnflag, l_linestatus)")),
    "op_grouping_sets": (_grouped("grouping_sets"), _grouped_sql("GROUPING SETS ((l_returnflag), (l_linestatus), ())")),
    "op_pivot": (_pivot, "SELECT l_returnflag, COUNT(*) FILTER (WHERE l_linestatus = 'O') AS open, COUNT(*) FILTER (WHERE l_linestatus = 'F') AS final FROM lineitem GROUP BY l_returnflag"),
    "op_window_ranks": (_ranks, _RANKS_SQL),
    "op_window_shifts": (_shifts, _SHIFTS_SQL),
    "op_window_frames": (_frames, _FRAMES_SQL),
    "op_top_k": (_top, "SELECT p_partkey, (p_size * 1000 + p_partkey)::BIGINT AS score FROM part ORDER BY score, p_partkey LIMIT 25"),
    "op_offset": (lambda s, d: t(s, d, "part").select("p_partkey").orderBy("p_partkey").offset(10).limit(15), "SELECT p_partkey FROM part ORDER BY p_partkey LIMIT 15 OFFSET 10"),
    "op_math": (_math, _MATH_SQL),
    "op_strings": (_strings, _STRINGS_SQL),
    "op_dates": (_dates, _DATES_SQL),
    "op_arrays": (_arrays, _ARRAYS_SQL),
    "op_json": (lambda s, d: t(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events"),
    "op_tumbling_window": (_tumbling, "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, COUNT(*) AS n FROM events GROUP BY 1, 2"),
    "op_kll_quantiles": (_kll, "SELECT q, TRUE AS close FROM (SELECT unnest([0.1, 0.25, 0.5, 0.75, 0.9]::DOUBLE[]) AS q)"),
    "op_cross_join": (_cross, "SELECT n_name, r_name, n_regionkey = r_regionkey AS own FROM nation CROSS JOIN region"),
    "op_sliding_window": (_sliding, "SELECT strftime(date_trunc('day', ts) - k * INTERVAL 1 DAY, '%Y-%m-%d') AS day, event_type, COUNT(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1, 2"),
    "op_session_window": (_sessions, _SESSIONS_SQL),
    "op_left_join": (_outer("left"), _outer_sql("LEFT")),
    "op_right_join": (_outer("right"), _outer_sql("RIGHT")),
    "op_full_join": (_outer("full"), _outer_sql("FULL")),
    "op_semi_join": (_outer("left_semi"), "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)"),
    "op_anti_join": (_outer("left_anti"), "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)"),
    "op_union_all": (_sets("union"), _sets_sql("UNION ALL")),
    "op_intersect": (_sets("intersect"), _sets_sql("INTERSECT")),
    "op_intersect_all": (_sets("intersectAll"), _sets_sql("INTERSECT ALL")),
    "op_except": (_sets("subtract"), _sets_sql("EXCEPT")),
    "op_except_all": (_sets("exceptAll"), _sets_sql("EXCEPT ALL")),
}
