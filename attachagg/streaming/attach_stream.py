"""Attaching a stream of detail rows to a base that stays.

A stream meets the base by an inner join and is aggregated per base key; the rows without a match are
added when the result is read (``with_all_rows``), as no stream can emit what has not happened. A phase
that reads another's result would need that one finished: ``attach_batches`` evaluates such series
per micro-batch over what is stored.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..functions.aggs import Agg
from ..functions.expr import Expr, all_of
from ..operators.attach import D, _join_back, _own, _prefixed, split
from ..operators.base import Base, Detail


def attach_stream(base: Base, stream: DataFrame, aggs: Sequence[Agg], on: Expr, *, watermark: tuple[str, str] | None = None, window: tuple[str, str] | None = None, name: str = "") -> DataFrame:
    """A streaming DataFrame with one row per base key (and window) met so far.

    watermark: (event time column, delay); window: (event time column, length). Event times without
    time zone are cast, as watermarks need instants.
    """
    made = {n for a in aggs for n in [a.name(name)]}
    if {n for s, n in on.refs() if s == "B"} & made:
        raise ValueError("a phase on a stream cannot read its own or another phase's result; use attach_batches")
    times = {t[0] for t in (watermark, window) if t}
    rows = stream.withColumns({t: F.col(t).cast("timestamp") for t in times})
    if watermark:
        rows = rows.withWatermark(*watermark)
    s = split(on)
    rows = rows.select(*(_own(c).alias(f"{D}{c}") for c in rows.columns))
    on_all = all_of([*(b.same(r) if safe else b == r for b, r, safe in s.equal), *s.base, *s.detail, *s.rest])
    keys = [_own(d) for d in base.dims]
    if window:
        keys.append(F.window(_prefixed(window[0]), window[1]).alias("window"))
    both = rows.join(F.broadcast(base.df.select(*base.dims)), on_all.col(_own, _prefixed))  # the base stays, and is small
    return both.groupBy(*keys).agg(*(a.whole(*a.of(_own, _prefixed, None)).alias(a.name(name)) for a in aggs))


def deduplicated(stream: DataFrame, key: str, time: str, delay: str) -> DataFrame:
    """Events delivered twice within the delay count once."""
    return stream.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, delay).dropDuplicatesWithinWatermark([key])


def with_all_rows(base: Base, found: DataFrame, counts: Sequence[str] = ()) -> DataFrame:
    """Every base row, with what a stream has found for it."""
    out = _join_back(base.df, found, list(base.dims))
    return out.withColumns({c: F.coalesce(c, F.lit(0)) for c in counts})


def run_to_memory(df: DataFrame, table: str, mode: str = "complete") -> StreamingQuery:
    """All that is available now, into a table in memory; for tests and small results."""
    q = df.writeStream.outputMode(mode).format("memory").queryName(table).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def attach_batches(stream: DataFrame, store: str, plan_of: Callable[[Detail], DataFrame], sink: Callable[[DataFrame, int], None], checkpoint: str) -> StreamingQuery:
    """Dependent phases over a stream: each micro-batch is added to ``store`` and the series evaluated over it."""

    def step(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{store}/batch={number}")  # a repeated batch replaces itself
        spark = batch.sparkSession
        sink(plan_of(Detail(spark.read.parquet(store).drop("batch"), "stored")), number)

    return stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
