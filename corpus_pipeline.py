"""A corpus pipeline of five of the training-data operators, each stage written and reread before the next.

Defined cases, for every stage: columns of any names pass through as they are, those named like an operator's own too; rows with
a null id or a common one are rows of their own, told apart by a hash of id and text; rows repeated as a whole are copies; an
empty table gives an empty table; texts of any length are read whole.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from paretoscope.llm import jaccard, mixing, packing, quality_rules, suffix
from paretoscope.llm.session import materialize, table


def _row(docs: DataFrame):
    """All columns as one, which no operator's own columns clash with."""
    return F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__row")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the line-first rules, with their failing lines removed. Null and blank texts go."""
    judged = quality_rules.apply_rules(docs.select(_row(docs), "text"))
    # a generator rather than a filter, which Spark would push through the rules and so evaluate them many times over; an outer
    # one, of which no filter is inferred
    passed = judged.select("__row", F.explode_outer(F.when(F.col("kept"), F.array("clean_text"))).alias("__clean")).where("__clean IS NOT NULL")
    return passed.select(*[F.col("__clean").alias("text") if c == "text" else F.col(f"__row.`{c}`") for c in docs.columns])


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of similar documents one row with the smallest id; nulls come after all ids. Rows of one id whose texts
    aren't similar all stay, as do rows without a word."""
    found = jaccard.similar_components(docs.select("doc_id", "text"))
    words = found.where("node IS NOT NULL")
    least = words.groupBy("node").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "mark")).alias("m"))
    kept = least.select(F.col("m.mark").alias("mark"), F.lit(True).alias("kept"))
    counts = words.groupBy("mark").agg(F.count("*").alias("n")).join(kept, "mark", "left").where("kept IS NULL OR n > 1")
    # marks whose rows go, and those of which one row stays
    other = materialize(counts.select("mark", F.coalesce("kept", F.lit(False)).alias("kept")), "other-marks")
    mark = next(n for n in (f"__mark{k}" for k in range(len(docs.columns) + 1)) if n not in docs.columns)
    rows = docs.withColumn(mark, jaccard.mark_of(F.col("doc_id"), F.col("text")))
    single = rows.join(other.select(F.col("mark").alias(mark)), mark, "left_anti")
    one = rows.join(other.where("kept").select(F.col("mark").alias(mark)), mark, "left_semi").dropDuplicates([mark])
    own = [F.col(f"`{c}`") for c in docs.columns]
    return single.select(*own).unionByName(one.select(*own))


def passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without passages (400 bytes, or 50 words) that stand elsewhere too; those with no word left go."""
    return suffix.deduplicated(docs, words=True).where(F.col("text").rlike(r"[^\x20\x09-\x0D]"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix of sources takes them."""
    mix = mixing.fit(materialize(mixing.sized(docs.select("doc_id", "source", "text")).select("doc_id", "source", "size"), "sizes"))
    taken = mixing.apply(mixing.sized(docs.select(_row(docs), "doc_id", "source", "text")), mix).where("copies > 0")
    return taken.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("copies")))).select("__row.*")


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents and their places in sequences."""
    return packing.pack(docs, packing.default_tokenizer())


STAGES = [
    ("quality rules", quality),
    ("n-gram Jaccard join", near_duplicates),
    ("suffix-array dedup", passages),
    ("mixing sources", mixture),
    ("best-fit packing", packed),
]

#: Connected components, suffix sorting, Newton steps and a tokenizer's ids are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
