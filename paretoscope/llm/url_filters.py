"""URL filters over time, in DataFrame functions only.

A list's dated entries (a pattern is added or removed on a day) become validity intervals. Every capture is judged by the
entries that were active when it was fetched: an as-of join on the patterns that its URL can match, which are its host, the
host's parent domains, and the host with the first part of its path. The most specific active entry decides.

Intervals are cut at month ends and joined on pattern and month, so that a pattern with a long history or a host with many
captures is spread over as many keys as it has months; what remains uneven is an equi-join, which Spark can split.

Defined cases: a null or unparsable URL has no host and isn't blocked; a capture without a fetch day isn't blocked; repeated
entries count once; a pattern's categories (null is one) are added and removed apart, and of several active ones the least in
order decides; on a day with both an addition and a removal of a pattern in a category the removal holds; one removed before it
was added is ignored; repeated captures are returned each; empty tables give empty results; other columns pass through, and
those named like the verdict's are replaced.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .session import materialize, table

VERDICT = ("host", "pattern", "category", "blocked")
#: Fixed values of the query's history: its first day, the days that captures spread over.
FIRST_DAY, DAYS = "2023-01-01", 720
FOREVER = "9999-12-31"
#: Hosts that are addresses: numbers and full stops only, or in brackets.
ADDRESS = r"^\[|^[0-9.]+$"


def host_of(url: Column) -> Column:
    """Lower-case host without port, user or trailing dot; null if there is none."""
    found = F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.\-]*://(?:[^/?#@]*@)?(\[[^\]/?#]*\]|[^/?#:\[\]]+)", 1))
    return F.when(F.length(found) > 0, F.regexp_replace(found, r"\.+$", ""))


def patterns_of(url: Column, host: Column) -> Column:
    """Patterns that a URL can match, the most specific first: of a host every suffix of two labels or more, or the host itself
    if it has one label or is an address of numbers."""
    first = F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.\-]*://[^/?#]+/([^/?#]+)", 1)
    labels = F.split(host, r"\.")
    parents = F.transform(
        F.sequence(F.lit(1), F.greatest(F.size(labels) - 1, F.lit(1))),
        lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."),
    )
    parents = F.when(host.rlike(ADDRESS), F.array(host)).otherwise(parents)
    return F.when(host.isNotNull(), F.concat(F.when(F.length(first) > 0, F.array(F.concat(host, F.lit("/"), first))).otherwise(F.array().cast("array<string>")), parents))


def intervals(entries: DataFrame) -> DataFrame:
    """pattern, category, since, until (exclusive) of dated entries: pattern, category, day, added."""
    each = entries.where("pattern IS NOT NULL AND day IS NOT NULL").groupBy("pattern", "category", "day").agg(F.min("added").alias("added"))
    later = F.lead("day").over(W.partitionBy("pattern", "category").orderBy("day"))
    return each.withColumn("until", F.coalesce(later, F.lit(FOREVER).cast("date"))).where("added").select("pattern", "category", F.col("day").alias("since"), "until")


def judge(captures: DataFrame, entries: DataFrame) -> DataFrame:
    """captures (with url and fetched, a date) and host, pattern, category, blocked.

    Intervals are laid out over the months from the first capture's to the last one's.
    """
    own = [c for c in captures.columns if c not in VERDICT]
    base = captures.select(*own, host_of(F.col("url")).alias("host"))
    first, last = captures.agg(F.min("fetched"), F.max("fetched")).first()
    day = lambda x: F.lit(x).cast("date")
    begin, end = F.greatest("since", day(first)), F.least(F.date_sub("until", 1), day(last))
    seen = intervals(entries).where((begin <= end) & F.lit(first is not None))
    spread = seen.withColumn("month", F.explode(F.sequence(F.trunc(begin, "month"), F.trunc(end, "month"), F.expr("interval 1 month"))))
    # written first, so that its size is known: Spark broadcasts it below its threshold and shuffles otherwise
    listed = materialize(spread.select(F.col("pattern").alias("__p"), F.col("category").alias("__c"), "since", "until", "month"), "intervals")
    # one row for each distinct url and day, then its few patterns
    asked = base.where("host IS NOT NULL AND fetched IS NOT NULL").groupBy("url", "fetched").agg(F.first("host").alias("host"))
    tried = asked.select("url", "fetched", F.posexplode(patterns_of(F.col("url"), F.col("host"))).alias("__place", "__p"), F.trunc("fetched", "month").alias("month"))
    hits = tried.join(listed, ["__p", "month"]).where("fetched >= since AND fetched < until")
    best = hits.groupBy("url", "fetched").agg(F.min_by(F.struct("__p", "__c"), F.struct("__place", "__c")).alias("hit"))
    known = best.select(F.col("url").alias("__u"), F.col("fetched").alias("__f"), F.col("hit.__p").alias("pattern"), F.col("hit.__c").alias("category"))
    joined = base.join(known, (F.col("url") == F.col("__u")) & (F.col("fetched") == F.col("__f")), "left")
    return joined.select(*own, "host", "pattern", "category", F.col("pattern").isNotNull().alias("blocked"))


def _number(x: Column, salt: str) -> Column:
    """A fixed number of 24 bits for a string."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(salt), x)), 1, 6), 16, 10).cast("int")


def capture_days(pages: DataFrame) -> DataFrame:
    """The pages table has no fetch days: a fixed day in a span of DAYS for each page."""
    return pages.withColumn("fetched", F.date_add(F.lit(FIRST_DAY).cast("date"), F.pmod(F.col("page_id") * 37, F.lit(DAYS)).cast("int")))


def history(pages: DataFrame) -> DataFrame:
    """A dated list over the hosts of pages and their parent domains: each pattern is added once or twice and removed once."""
    hosts = pages.select(host_of(F.col("url")).alias("pattern")).where("pattern IS NOT NULL").distinct()
    labels = F.split("pattern", r"\.")
    parents = hosts.where(F.size(labels) > 2).select(F.array_join(F.slice(labels, 2, F.size(labels)), ".").alias("pattern"))
    names = hosts.unionByName(parents).distinct().where(_number(F.col("pattern"), "listed") % 3 == 0)
    start = _number(F.col("pattern"), "start") % 400
    span = 20 + _number(F.col("pattern"), "span") % 200
    category = F.element_at(F.array(F.lit("adult"), F.lit("malware"), F.lit("spam")), 1 + _number(F.col("pattern"), "kind") % 3)
    steps = F.array(*[F.struct(d.alias("d"), F.lit(a).alias("a")) for d, a in ((start, True), (start + span, False), (start + span + 90, True))])
    dated = names.select("pattern", category.alias("category"), F.explode(steps).alias("s"))
    return dated.select("pattern", "category", F.date_add(F.lit(FIRST_DAY).cast("date"), F.col("s.d")).alias("day"), F.col("s.a").alias("added"))


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    found = judge(capture_days(pages), history(pages))
    return found.select("page_id", "host", F.date_format("fetched", "yyyy-MM-dd").alias("fetched"), "pattern", "category", "blocked")
