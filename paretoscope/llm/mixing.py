"""Mixing sources to target weights by entropy balancing, in DataFrame functions only.

Each source gets a token target. A document's rate is between 0 and 2; with p half of it, the problem is to maximise the sum
over a source's documents of w * (-p log p - (1 - p) log(1 - p)) subject to the sum of size * 2p being the target. The weights
are w = size / tilt, tilt = log(1 + size) / scale, so that a long document is held near its even rate more firmly and long ones
don't take or lose all the mass. The dual's one variable a source, theta, gives p = 1 / (1 + exp(-theta * tilt)), and the dual's
gradient is expected tokens less the target. Newton steps, kept inside a bracket, run over counts of documents by source and
size, so no step reads texts again; a dual that doesn't settle raises. Rates become copies by a fixed hash of the document id, and
one cut per source moves the last documents in or out so that the source's total comes next to its target.

Defined cases: a null text has size 0; a null source is a source of its own, last in order; repeated rows count each
and get equal copies; a source of size 0 has target 0; an empty table gives an empty result; sums are of integers, so
reruns agree.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .session import discard, materialize, table, words_of

WEIGHTS = (3, 1, 2)
SHARE = 1.5
MOST = 2
BINS = 4096
STEPS = 40
#: Sums are of integers: rates times so many parts.
PARTS = 1_000_000
#: Columns that fit() and apply() add; a table's own columns of these names are replaced.
FITTED = ("source_size", "target", "theta", "scale", "full", "cut", "rate", "whole", "bin", "copies", "taken", "lo", "hi", "done")


def targets(sizes: DataFrame, weights: tuple = WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """source, source_size, target of each source; one row a source, so ordering them is one small task.

    Sharing the excess again by weight until none is above its limit ends at min(limit, weight * level); the level comes
    from running sums in the order of limit / weight.
    """
    each = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    place = F.row_number().over(W.orderBy(F.col("source").asc_nulls_last())) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(place, F.lit(len(weights))) + 1).cast("int"))
    weighed = each.withColumn("__w", weight).withColumn("__most", F.col("source_size") * float(most))
    order = W.orderBy((F.col("__most") / F.col("__w")), F.col("source").asc_nulls_first())
    before = order.rowsBetween(W.unboundedPreceding, -1)
    everything = W.partitionBy()
    left = F.sum("source_size").over(everything) * share - F.coalesce(F.sum("__most").over(before), F.lit(0.0))
    rest = F.sum("__w").over(everything) - F.coalesce(F.sum("__w").over(before), F.lit(0.0))
    level = weighed.withColumn("__level", left / rest)
    # limits come in the order of their levels: the first source whose limit isn't reached fixes the level of all later ones
    free = F.min(F.when(F.col("__level") * F.col("__w") < F.col("__most"), F.struct(F.col("__most") / F.col("__w"), F.col("__level").alias("v")))).over(everything)
    capped = F.col("__w") * F.coalesce(free["v"], F.lit(float("inf")))
    return level.select("source", "source_size", F.least("__most", capped).alias("target"))


def _tilt(size: Column, scale: Column) -> Column:
    return F.log1p(size.cast("double")) / scale


def _rate(theta: Column, size: Column, scale: Column, most: float = MOST) -> Column:
    return F.lit(float(most)) / (1 + F.exp(F.least(F.greatest(-theta * _tilt(size, scale), F.lit(-500.0)), F.lit(500.0))))


def _draw(key: Column) -> Column:
    """A fixed number in [0, 1) for each document."""
    return F.call_function("shiftrightunsigned", F.xxhash64(key, F.lit(9)), F.lit(11)) / F.lit(float(1 << 53))


def _with(left: DataFrame, right: DataFrame, how: str = "inner") -> DataFrame:
    """left with right's columns for the same source, null included."""
    other = right.withColumnRenamed("source", "__s")
    return left.join(other, F.col("source").eqNullSafe(F.col("__s")), how).drop("__s")


def fit(sizes: DataFrame, key: str = "doc_id", most: float = MOST) -> DataFrame:
    """One row a source: source, source_size, target, theta, scale, full and cut. sizes: key, source, size."""
    goal = materialize(targets(sizes, most=most), "targets")
    counts = materialize(sizes.where("size > 0").groupBy("source", "size").agg(F.count("*").alias("n")), "size-counts")
    scale = counts.groupBy("source").agg(F.log1p(F.sum(F.col("size") * F.col("n")) / F.sum("n")).alias("scale"))
    full = F.col("target") >= F.col("source_size") * float(most) * (1 - 1e-12)
    even = F.least(F.greatest(F.col("target") / F.greatest(F.col("source_size") * float(most), F.lit(1.0)), F.lit(1e-9)), F.lit(1 - 1e-9))
    state = _with(goal, scale, "left").select(
        "source", "source_size", "target", F.coalesce("scale", F.lit(1.0)).alias("scale"), full.alias("full"),
        F.log(even / (1 - even)).alias("theta"), F.lit(-4000.0).alias("lo"), F.lit(4000.0).alias("hi"), F.lit(False).alias("done"),
    )
    state = materialize(state, "dual")
    for _ in range(STEPS):
        at = _with(counts, state.where("NOT full AND NOT done"))
        rate = _rate(F.col("theta"), F.col("size"), F.col("scale"), most)
        mass = F.col("size") * F.col("n")
        parts = lambda x: F.sum(F.round(x * PARTS).cast("decimal(28,0)")).cast("double") / PARTS
        moved = at.groupBy("source").agg(parts(mass * rate).alias("now"), parts(mass * rate * (1 - rate / most) * _tilt(F.col("size"), F.col("scale"))).alias("slope"))
        gap = F.col("now") - F.col("target")
        lo, hi = F.when(gap < 0, F.col("theta")).otherwise(F.col("lo")), F.when(gap >= 0, F.col("theta")).otherwise(F.col("hi"))
        newton = F.col("theta") - gap / F.greatest("slope", F.lit(1e-12))
        step = F.when((newton > lo) & (newton < hi), newton).otherwise((lo + hi) / 2)
        ends = F.abs(gap) <= F.greatest(F.col("target") * 1e-6, F.lit(1e-3))
        joined = _with(state, moved, "left").select(
            "source", "source_size", "target", "scale", "full",
            F.when(F.col("now").isNull() | ends, F.col("theta")).otherwise(step).alias("theta"),
            F.when(F.col("now").isNull(), F.col("lo")).otherwise(lo).alias("lo"), F.when(F.col("now").isNull(), F.col("hi")).otherwise(hi).alias("hi"),
            (F.col("now").isNull() | ends).alias("done"),
        )
        before, state = state, materialize(joined, "dual")
        discard(before)
        if not state.where("NOT done").head(1):
            break
    else:
        raise RuntimeError(f"a source's dual has not settled after {STEPS} steps")
    drawn = _rated(sizes, state, key, most)
    bins = drawn.where("whole < 2 AND size > 0").groupBy("source", "bin").agg(F.sum("size").alias("size"))
    base = drawn.groupBy("source").agg(F.sum(F.col("whole") * F.col("size")).alias("base"))
    bins, base = materialize(bins, "bins"), materialize(base, "whole")
    up_to = F.sum("size").over(W.partitionBy("source").orderBy("bin"))
    each = bins.select("source", "bin", up_to.alias("up_to")).unionByName(base.select("source", F.lit(-1).cast("long").alias("bin"), F.lit(0).cast("long").alias("up_to")))
    off = F.abs(F.col("base") + F.col("up_to") - F.col("target"))
    cut = _with(_with(each, base), state.select("source", "target")).groupBy("source").agg(F.min_by("bin", F.struct(off, F.col("bin"))).alias("cut"))
    columns = ("source", "source_size", "target", "theta", "scale", "full")
    result = materialize(_with(state, cut, "left").select(*columns, F.coalesce("cut", F.lit(-1)).alias("cut")), "mix")
    discard(goal, counts, state, bins, base)
    return result


def _rated(docs: DataFrame, state: DataFrame, key: str, most: float) -> DataFrame:
    clash = [c for c in docs.columns if c in FITTED]
    joined = _with(docs.drop(*clash), state)
    rate = F.when(F.col("full"), F.lit(float(most))).otherwise(_rate(F.col("theta"), F.col("size"), F.col("scale"), most))
    return (
        joined.withColumn("rate", rate)
        .withColumn("whole", F.floor(F.col("rate")).cast("int"))
        .withColumn("bin", F.floor((_draw(F.col(key)) - (F.col("rate") - F.col("whole")) + 1) * (BINS // 2)).cast("long"))
    )


def apply(docs: DataFrame, mix: DataFrame, key: str = "doc_id", most: float = MOST) -> DataFrame:
    """docs (with key, source, size) and their source_size, target, rate, copies and taken.

    mix is a small table of known size, so Spark broadcasts it below its threshold and shuffles otherwise.
    """
    rated = _rated(docs, mix, key, most)
    copies = F.col("whole") + F.when((F.col("whole") < 2) & (F.col("bin") <= F.col("cut")), 1).otherwise(0)
    return rated.select(*[c for c in docs.columns if c not in FITTED], "source_size", "target", "rate", copies.cast("long").alias("copies"), (copies * F.col("size")).cast("long").alias("taken"))


def sized(docs: DataFrame, text: str = "text") -> DataFrame:
    return docs.withColumn("size", F.size(words_of(F.col(text))).cast("long"))


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    sizes = materialize(sized(docs).select("doc_id", "source", "size"), "sizes")
    return apply(sizes, fit(sizes)).select("doc_id", "size", "source_size", "target", "taken", "copies", "source")
