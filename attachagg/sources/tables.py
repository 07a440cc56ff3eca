"""Tables, the two fact views over them, files of points, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_tables(spark: SparkSession, sf_dir: str, names: list[str] = TABLES) -> dict[str, DataFrame]:
    """All tables, also as temporary views."""
    out = {n: table(spark, sf_dir, n) for n in names}
    for n, df in out.items():
        df.createOrReplaceTempView(n)
    return out


def _cents(column: str):
    return F.round(F.col(column) * 100).cast("long")


def sales(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    """One row per line item: cust, seg, prod, brand, dt, day, month, quarter, year, state, region, cents, qty.

    Only the tables behind the asked columns are joined, as foreign keys lose no rows.
    """
    want = set(columns) or {"cust", "seg", "prod", "brand", "dt", "day", "month", "quarter", "year", "state", "region", "cents", "qty"}
    df = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice", "l_quantity")
    if want & {"cust", "seg"}:
        df = df.join(table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    if "seg" in want:
        df = df.join(table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_mktsegment"), "o_custkey")
    if "brand" in want:
        df = df.join(table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand"), "l_partkey")
    if want & {"state", "region"}:
        df = df.join(table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("n_nationkey")), "l_suppkey")
        df = df.join(F.broadcast(table(spark, sf_dir, "nation")), "n_nationkey")  # nations: a fixed number of rows
    if "region" in want:
        df = df.join(F.broadcast(table(spark, sf_dir, "region").withColumnRenamed("r_regionkey", "n_regionkey")), "n_regionkey")
    made = {
        "cust": lambda: F.col("o_custkey"), "seg": lambda: F.col("c_mktsegment"), "prod": lambda: F.col("l_partkey"), "brand": lambda: F.col("p_brand"), "dt": lambda: F.col("l_shipdate"),
        "day": lambda: F.dayofmonth("l_shipdate"), "month": lambda: F.month("l_shipdate"), "quarter": lambda: F.quarter("l_shipdate"), "year": lambda: F.year("l_shipdate"),
        "state": lambda: F.col("n_name"), "region": lambda: F.col("r_name"), "cents": lambda: _cents("l_extendedprice"), "qty": lambda: F.col("l_quantity"),
    }
    return df.select(*(make().alias(k) for k, make in made.items() if k in want))


def payments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per order: cust, day, month, year, amount (cents), dt."""
    d = F.col("o_orderdate")
    return table(spark, sf_dir, "orders").select(
        F.col("o_custkey").alias("cust"), F.dayofmonth(d).alias("day"), F.month(d).alias("month"), F.year(d).alias("year"), _cents("o_totalprice").alias("amount"), d.alias("dt")
    )


def event_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "value", F.col("ts").cast("date").alias("day"), F.get_json_object("props", "$.k").cast("int").alias("k"))


def points_file(spark: SparkSession, path: str, kinds: dict[str, str], fmt: str = "csv") -> DataFrame:
    """A file of cube points; dimensions are read as text first, as they may hold the marker for ALL."""
    schema = ", ".join(f"{k} string" for k in kinds)
    return spark.read.schema(schema).format(fmt).options(header="true").load(path)


def save(df: DataFrame, path: str, fmt: str = "parquet", by: list[str] | None = None, mode: str = "overwrite") -> None:
    """Write a result, in folders by ``by`` (such as the granularity of a cube)."""
    w = df.write.mode(mode).format(fmt)
    (w.partitionBy(*by) if by else w).save(path)


def save_clustered(df: DataFrame, name: str, keys: list[str], buckets: int) -> None:
    """A table bucketed and sorted by ``keys``, so that attaches on them need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)
