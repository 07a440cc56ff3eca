"""URL filters over time: list entries become validity intervals, captures meet those active at fetch.

A list is a log of dated changes (list, pattern, action add or remove, at). Changes of a pattern on a
list become half-open intervals [from, to): an ``add`` opens one unless it is open, a ``remove`` closes
it, what is never closed stays open. A pattern is a host or a parent domain, and covers all
hosts below it. Every capture (page_id, url, fetched_at) is looked up by each suffix of its host among
the patterns, and the intervals that hold the fetch time decide.

Intervals are folded to one row per pattern before the join, so a capture's suffix meets one row at
most; a host with a third of all captures is a skewed probe side, which Spark splits.

Defined cases: an entry or capture without pattern, url or time matches nothing; of changes of one
pattern, list and time the last in the order remove, add decides; captures that repeat are each evaluated; a
host is lower-cased, without user, port and final dot; empty tables give no matches; extra columns
are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import table

FOREVER = "9999-12-31"


def host_of(url: Column) -> Column:
    return F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+?)\.?(?::[0-9]*)?(?:[/?#]|$)", 1))


def suffixes(host: Column) -> Column:
    """The host and its parent domains of two labels at least (of one, if it has no more)."""
    labels = F.split(host, r"\.")
    starts = F.sequence(F.lit(1), F.greatest(F.size(labels) - 1, F.lit(1)))
    return F.transform(starts, lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))


def intervals(log: DataFrame) -> DataFrame:
    """(list, pattern, from, to) from dated changes."""
    log = log.where("list IS NOT NULL AND pattern IS NOT NULL AND at IS NOT NULL AND action IN ('add', 'remove')")
    marks = log.groupBy("list", F.lower("pattern").alias("pattern"), F.col("at").cast("timestamp").alias("at")).agg((F.min("action") == "add").alias("on"))
    w = Window.partitionBy("list", "pattern").orderBy("at")
    turns = marks.withColumn("was", F.coalesce(F.lag("on").over(w), F.lit(False))).where(F.col("on") != F.col("was"))
    out = turns.withColumn("to", F.coalesce(F.lead("at").over(w), F.lit(FOREVER).cast("timestamp")))
    return out.where("on").select("list", "pattern", F.col("at").alias("from"), "to")


def evaluate(captures: DataFrame, log: DataFrame) -> DataFrame:
    """page_id, url, host, fetched_at, n_active, rule (the longest pattern), lists, blocked per capture."""
    by = intervals(log).groupBy("pattern").agg(F.collect_list(F.struct("list", "from", "to")).alias("spans"))
    dated = captures.schema["fetched_at"].dataType.typeName() == "date"
    fetched = F.col("fetched_at") if dated else F.col("fetched_at").cast("timestamp")  # a date is its first instant
    own = captures.select("page_id", "url", fetched.alias("fetched_at"), host_of(F.col("url")).alias("host"))
    # Equal captures are judged once and counted, then given back as often as they came.
    own = own.groupBy("page_id", "url", "fetched_at", "host").agg(F.count(F.lit(1)).cast("int").alias("times"))
    looked = own.withColumn("pattern", F.explode_outer(F.when(F.length("host") > 0, suffixes(F.col("host"))))).join(by, "pattern", "left")
    active = F.filter("spans", lambda s: (s["from"] <= F.col("fetched_at").cast("timestamp")) & (F.col("fetched_at").cast("timestamp") < s["to"]))
    hits = looked.withColumn("active", F.coalesce(active, F.expr("array()").cast("array<struct<list:string,from:timestamp,to:timestamp>>")))
    some = F.size("active") > 0
    found = hits.groupBy("page_id", "url", "fetched_at", "host", "times").agg(
        F.sum(F.size("active")).cast("long").alias("n_active"),
        F.max_by(F.when(some, F.col("pattern")), F.when(some, F.length("pattern"))).alias("rule"),
        F.array_join(F.array_sort(F.array_distinct(F.flatten(F.collect_list(F.transform("active", lambda s: s["list"]))))), ",").alias("lists"),
    )
    found = found.withColumn("times", F.explode(F.array_repeat(F.lit(1), F.col("times")))).drop("times")
    return found.withColumn("blocked", F.col("n_active") > 0)


def _number(column: str, salt: str) -> Column:
    """A number below 2 ** 28 from the text of a column, the same in other SQL dialects."""
    return F.conv(F.substring(F.md5(F.concat(F.col(column).cast("string"), F.lit(salt))), 1, 7), 16, 10).cast("long")


def captures_and_log(pages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Captures dated by their id, and a log about the hosts and domains that occur, dated by their names."""
    day = F.lit("2024-01-01").cast("date")
    dated = pages.withColumn("fetched_at", F.date_add(day, F.pmod(_number("page_id", "fetch"), F.lit(360)).cast("int")))
    names = pages.select(F.explode(suffixes(host_of(F.col("url")))).alias("pattern")).where("pattern <> ''").distinct()
    # Two thirds of the names were listed, at one to three times, on one of three lists.
    k = F.pmod(_number("pattern", "kind"), F.lit(9))
    start = F.pmod(_number("pattern", "start"), F.lit(200)).cast("int")
    name = F.concat(F.lit("list_"), F.pmod(_number("pattern", "list"), F.lit(3)).cast("string"))
    change = F.explode(F.array(*(F.struct(F.lit(n).alias("i"), F.lit("add" if n % 2 == 0 else "remove").alias("action"), F.date_add(day, start + F.lit(30 * n)).alias("at")) for n in range(5))))
    log = names.where(k < 6).select(name.alias("list"), "pattern", k.alias("k"), change.alias("c")).where(F.col("c.i") <= F.pmod("k", F.lit(5)))
    return dated, log.select("list", "pattern", "c.action", "c.at")


def op10_temporal_lists(spark, sf_dir: str) -> DataFrame:
    return evaluate(*captures_and_log(table(spark, sf_dir, "pages").select("page_id", "url")))


OP10_SQL = r"""
WITH own AS (
  SELECT row_number() OVER () AS nr, page_id, url, lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+?)\.?(?::[0-9]*)?(?:[/?#]|$)', 1)) AS host,
    DATE '2024-01-01' + (('0x' || substr(md5(page_id::VARCHAR || 'fetch'), 1, 7))::BIGINT % 360)::INT AS fetched_at FROM pages
), looked AS (
  SELECT *, unnest(list_transform(range(1, greatest(len(string_split(host, '.')), 2)), lambda i: array_to_string(string_split(host, '.')[i:], '.'))) AS pattern FROM own WHERE host <> ''
), names AS (
  SELECT pattern, ('0x' || substr(md5(pattern || 'kind'), 1, 7))::BIGINT % 9 AS k, (('0x' || substr(md5(pattern || 'start'), 1, 7))::BIGINT % 200)::INT AS start,
    'list_' || ('0x' || substr(md5(pattern || 'list'), 1, 7))::BIGINT % 3 AS list FROM (SELECT DISTINCT pattern FROM looked)
), spans AS (
  SELECT pattern, list, DATE '2024-01-01' + start + 30 * i::INT AS since,
    CASE WHEN i + 1 <= k % 5 THEN DATE '2024-01-01' + start + 30 * (i + 1)::INT ELSE DATE '9999-12-31' END AS until
  FROM names, range(0, 5, 2) t(i) WHERE k < 6 AND i <= k % 5
), hits AS (
  SELECT l.nr, l.pattern, s.list FROM looked l JOIN spans s ON l.pattern = s.pattern AND s.since <= l.fetched_at AND l.fetched_at < s.until
)
SELECT o.page_id, o.url, o.fetched_at, o.host, count(h.pattern) AS n_active, arg_max(h.pattern, length(h.pattern)) AS rule,
  coalesce(string_agg(DISTINCT h.list, ',' ORDER BY h.list), '') AS lists, count(h.pattern) > 0 AS blocked
FROM own o LEFT JOIN hits h ON o.nr = h.nr GROUP BY o.nr, 1, 2, 3, 4
"""
