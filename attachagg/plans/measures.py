"""What a plan costs, and how far an approximation is off."""

from __future__ import annotations

import re
import uuid
from collections.abc import Iterator, Sequence
from contextlib import contextmanager
from functools import reduce

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from ..functions.expr import Expr, all_of, any_of
from ..operators.attach import D, Plan, _own, _prefixed, transferred
from ..operators.base import Base, Detail
from .schedule import longest_chain


def scan_count(plan: Plan) -> int:
    return plan.scan_count()


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def physical_scans(df: DataFrame) -> int:
    """File scans in the executed plan, without those whose exchange is reused."""
    return len(re.findall(r"FileScan|\bScan parquet", plan_text(df)))


def rows_read(detail: Detail, plan_of) -> int:
    """Rows of a detail that reach a plan: ``plan_of(detail)`` is run with the rows counted."""
    seen = Observation("rows")
    from dataclasses import replace

    counted = replace(detail, df=detail.df.observe(seen, F.count(F.lit(1)).alias("n")))
    plan_of(counted).write.format("noop").mode("overwrite").save()
    return seen.get["n"]


def run_costs(df: DataFrame) -> dict[str, int]:
    """Runs a plan, and sums the rows that its tasks read, and the bytes they shuffled and spilled; ``peak_bytes`` is a task's most execution memory."""
    spark = df.sparkSession
    sc, group = spark.sparkContext, f"costs-{uuid.uuid4().hex}"
    with kept_group(spark):
        sc.setJobGroup(group, "costs of a plan")
        df.write.format("noop").mode("overwrite").save()
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    stages = stages_of(sc, group)
    return {
        "input_rows": sum(s.inputRecords() for s in stages),
        "shuffle_bytes": sum(s.shuffleWriteBytes() for s in stages),
        "spill_bytes": sum(s.diskBytesSpilled() for s in stages),
        "peak_bytes": max((s.peakExecutionMemory() for s in stages), default=0),
    }


def stages_of(sc, group: str) -> list:
    """Spark's records of the stages that a job group ran, the last attempt of each.

    Spark keeps a bounded number of records and forgets those of skipped stages first; what ran must all be there.
    """
    tracker, store = sc.statusTracker(), sc._jsc.sc().statusStore()
    found = {}
    for job in tracker.getJobIdsForGroup(group):
        data = store.job(job)
        ids = [data.stageIds().apply(k) for k in range(data.stageIds().size())]
        for s in set(ids) - set(found):
            try:
                found[s] = store.lastStageAttempt(s)
            except Py4JJavaError as e:
                if e.java_exception.getClass().getName() != "java.util.NoSuchElementException":
                    raise
        if sum(s in found and found[s].numCompleteTasks() > 0 for s in ids) < data.numCompletedStages():
            raise RuntimeError("Spark has forgotten stages of this run; spark.ui.retainedStages is too small to measure it")
    return [s for s in found.values() if s.numCompleteTasks()]


@contextmanager
def kept_group(spark: SparkSession) -> Iterator[None]:
    """The thread's job group is afterwards what it was."""
    sc = spark.sparkContext
    names = ("spark.jobGroup.id", "spark.job.description", "spark.job.interruptOnCancel")
    before = [sc.getLocalProperty(k) for k in names]
    try:
        yield
    finally:
        for k, v in zip(names, before, strict=True):
            sc.setLocalProperty(k, v)


def hit_set_stats(base: Base, detail: Detail, on: Expr) -> DataFrame:
    """Per detail table: its rows, base rows, mean and largest number of base rows that one detail row updates."""
    rows = detail.df.select(*(_own(c).alias(f"{D}{c}") for c in detail.df.columns)).withColumn("__id", F.monotonically_increasing_id())
    hits = rows.join(base.df, on.col(_own, _prefixed)).groupBy("__id").agg(F.count(F.lit(1)).alias("h"))
    total = hits.agg(F.sum("h").alias("hits"), F.max("h").alias("largest"))
    n = detail.df.agg(F.count(F.lit(1)).alias("detail_rows")).crossJoin(base.df.agg(F.count(F.lit(1)).alias("base_rows"))).crossJoin(total)
    return n.select("detail_rows", "base_rows", F.coalesce("hits", F.lit(0)).alias("hits"), F.coalesce("largest", F.lit(0)).alias("largest"))


def probe_tests(base_rows: int, detail_rows: int, mean_hits: float, indexed: bool) -> float:
    """Predicate tests of scan-and-probe: every base row, or those the index yields."""
    return detail_rows * (mean_hits if indexed else base_rows)


def plan_pieces(base_rows: int, max_rows: int) -> dict[str, int]:
    m = max(1, -(-base_rows // max_rows))
    return {"pieces": m, "rows_each": -(-base_rows // m), "detail_scans": m}


def replication_factor(pieces: Sequence[tuple[object, object]], values: Sequence[object], transferred: bool) -> float:
    """Mean number of pieces that each detail row visits."""
    if not transferred or not values:
        return float(len(pieces))
    return sum(sum(lo <= v <= hi for lo, hi in pieces) for v in values) / len(values)


def copies(detail: Detail, phases: Sequence[Expr], column: str, ranges: Sequence[tuple[object, object]]) -> DataFrame:
    """Measured: the detail's rows, and how often they are read by passes over ranges of the base, without and with
    the ranges transferred to the detail."""
    reads = []
    for lo, hi in ranges:
        wanted = any_of([all_of(transferred(on, column, lo, hi)) for on in phases])
        reads.append(F.coalesce(F.count_if(wanted.col(_own, _own)), F.lit(0)))
    n = F.count(F.lit(1))
    return detail.df.agg(n.alias("detail_rows"), (n * len(ranges)).alias("copies_full"), reduce(lambda a, b: a + b, reads).alias("copies_transferred"))


def measured_probes(base: Base, detail: Detail, on: Expr) -> DataFrame:
    """Measured: predicate tests of scan-and-probe with all base rows, and with an index that yields the matching ones."""
    s = hit_set_stats(base, detail, on)
    return s.select("detail_rows", "base_rows", (F.col("detail_rows") * F.col("base_rows")).alias("tests_full"), F.col("hits").alias("tests_indexed"), "largest")


def schedule_stats(plan: Plan) -> dict[str, int]:
    from .schedule import dependencies

    needs = dependencies([p.reads() for p in plan.phases], [set(p.names()) for p in plan.phases])
    return {"phases": len(plan.phases), "passes": len(plan.passes()), "longest_chain": longest_chain(needs)}


def query_size(sql: str) -> dict[str, int]:
    """Sizes of a SQL text: blocks, group-bys and joins."""
    low = sql.lower()
    return {"selects": len(re.findall(r"\bselect\b", low)), "group_bys": len(re.findall(r"\bgroup\s+by\b", low)), "joins": len(re.findall(r"\bjoin\b", low))}


def rel_error(found: float, exact: float) -> float:
    return abs(found - exact) / abs(exact) if exact else abs(found)


def rank_error(found: float, values: Sequence[float], p: float = 0.5) -> float:
    """Distance of a quantile's rank from p, as a share of the values."""
    below, upto = sum(v < found for v in values), sum(v <= found for v in values)
    n = len(values)
    return max(0.0, below / n - p, p - upto / n)


def bag(df: DataFrame) -> dict:
    from collections import Counter

    cols = sorted(df.columns)
    return Counter(tuple(r[c] for c in cols) for r in df.collect())


def assert_same_bag(a: DataFrame, b: DataFrame) -> None:
    """Equal multisets of rows, columns by name; for tests."""
    x, y = bag(a), bag(b)
    assert x == y, (list((x - y).items())[:3], list((y - x).items())[:3])
