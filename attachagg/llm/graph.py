"""Connected components of links that are never gathered: alternating stars on DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, stored

MAX_ROUNDS = 60
#: Up to so many links are the work of one task: rounds without exchanges, and one file for a table.
FEW_LINKS = 200_000


def components(links: DataFrame, kind: str = "long") -> DataFrame:
    """(node, component) of every node of the undirected ``links`` (a, b); the component is its smallest node.

    Each round hangs the larger neighbours of a node, then the node with its smaller ones, under the
    smallest of them; the number of rounds grows with the logarithm of the longest path. A round's
    links are written to the shared folder; only their count and a checksum go to the driver.
    Few links are dealt to no more than one task, whatever the number of shuffle partitions.
    """
    scratch = Scratch(links.sparkSession)
    now = stored(links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), scratch)
    before, few = None, False
    for _ in range(MAX_ROUNDS):
        mark = tuple(now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if mark == before:
            break
        if before is None and (few := mark[0] <= FEW_LINKS):
            now = now.coalesce(1)
        before = mark
        both = now.select(F.explode(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))).alias("e")).select("e.a", "e.b")
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        # Stored, so that Spark may split the join of a node with very many neighbours.
        least = least if few else stored(least, scratch)
        # Larger neighbours go under the smallest of the node and its neighbours.
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b")
        # Spark doesn't see that a join of two single partitions is one.
        large = (large.coalesce(1) if few else large).distinct()
        # What hangs below a node goes, with the node, under the smallest of it.
        down = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(down, "a").select(F.explode(F.array(F.struct(F.col("b").alias("x"), F.col("m")), F.struct(F.col("a").alias("x"), F.col("m")))).alias("e"))
        now = stored(small.select(F.col("e.x").alias("a"), F.col("e.m").alias("b")).where("a <> b").distinct(), scratch)
        now = now.coalesce(1) if few else now
    else:
        raise RuntimeError("components did not settle")
    scratch.paths.pop()  # the last round's links stay
    scratch.free()
    heads = now.select(F.col("b").alias("node")).distinct().withColumn("component", F.col("node"))
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(heads).distinct()
