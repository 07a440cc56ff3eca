"""Base tables: they name the rows of an answer.

A base of several granularities (cube, rollup, grouping sets, points) carries ``__gid``: bit i from the
left is 1 where dimension i is rolled up, as SQL's grouping_id has it. A rolled-up dimension is NULL
too, but a real NULL has its bit at 0, so the two never mix.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

GID = "__gid"


@dataclass(frozen=True, eq=False)
class Detail:
    """A table that is aggregated.

    date_parts: {year column: date column} lets comparisons with a year become ranges of the date, which reach
    the scan. sites: the same relation in pieces by place, each with the values of ``site_column`` it holds.
    """

    df: DataFrame
    name: str = "r"
    date_parts: dict[str, str] = field(default_factory=dict)
    covers: frozenset[str] = frozenset()  # names of conditions it is filtered by, for comparison


@dataclass(frozen=True, eq=False)
class Base:
    df: DataFrame
    dims: tuple[str, ...]
    #: Whether ``dims`` name each row once. Never assumed: constructors that make the rows distinct say so.
    unique: bool = False
    #: Masks of the granularities, or None where every row keeps all dimensions.
    gids: tuple[int, ...] | None = None
    #: The detail of which this is exactly the set of keys.
    keys_of: Detail | None = None
    #: What names a row, where the dimensions alone don't.
    row_key: tuple[str, ...] | None = None

    # ---- constructors
    @staticmethod
    def distinct(detail: Detail | DataFrame, *dims: str, **computed: Column) -> Base:
        """The distinct values of attributes; ``computed`` adds attributes by expressions."""
        d = detail if isinstance(detail, Detail) else Detail(detail)
        cols = [*map(F.col, dims), *(c.alias(k) for k, c in computed.items())]
        return Base(d.df.select(*cols).distinct(), (*dims, *computed), unique=True, keys_of=None if computed else d)

    group_by = distinct

    @staticmethod
    def subcubes(detail: Detail | DataFrame, dims: list[str], sets: list[list[str]]) -> Base:
        """The listed granularities: the finest distinct level once, every other from it."""
        d = detail if isinstance(detail, Detail) else Detail(detail)
        masks = tuple(dict.fromkeys(mask(dims, s) for s in sets))
        finest = [x for x in dims if any(x in s for s in sets)]
        level = d.df.select(*finest).distinct() if finest else d.df.select(F.lit(1).alias("__one")).limit(1)
        kinds = dict(d.df.dtypes)
        parts = []
        for m in masks:
            own = kept(dims, m)
            rows = level.select(*own).distinct() if own else level.groupBy().agg(F.count(F.lit(1)).alias("__n")).where("__n > 0")
            parts.append(rows.select(*((F.col(x) if x in own else F.lit(None).cast(kinds[x])).alias(x) for x in dims), F.lit(m).cast("long").alias(GID)))
        return Base(reduce(DataFrame.unionByName, parts), tuple(dims), unique=True, gids=masks, keys_of=d)

    grouping_sets = subcubes

    @staticmethod
    def cube(detail: Detail | DataFrame, *dims: str) -> Base:
        return Base.subcubes(detail, list(dims), [list(s) for n in range(len(dims), -1, -1) for s in combinations(dims, n)])

    @staticmethod
    def rollup(detail: Detail | DataFrame, *dims: str) -> Base:
        return Base.subcubes(detail, list(dims), [list(dims[:n]) for n in range(len(dims), -1, -1)])

    @staticmethod
    def marginals(detail: Detail | DataFrame, *dims: str) -> Base:
        """Each attribute's values on their own."""
        return Base.subcubes(detail, list(dims), [[d] for d in dims])

    @staticmethod
    def table(df: DataFrame, *dims: str, all_marker: str | None = None, kinds: dict[str, str] | None = None) -> Base:
        """Rows of any table. With ``all_marker`` dimensions that hold it are rolled up; ``kinds`` casts the rest."""
        if all_marker is None:
            return Base(df, dims, unique=False, gids=None)
        kinds = kinds or {}
        marked = [F.coalesce(F.col(d) == all_marker, F.lit(False)) for d in dims]
        gid = reduce(lambda a, b: a * 2 + b, [m.cast("long") for m in marked])
        values = {d: F.when(~m, F.col(d)).cast(kinds.get(d, "string")) for d, m in zip(dims, marked, strict=True)}
        out = df.withColumn(GID, gid).withColumns(values)
        return Base(out, dims, unique=False, gids=tuple(range(2 ** len(dims))))

    @staticmethod
    def query(spark: SparkSession, sql: str, *dims: str) -> Base:
        return Base.table(spark.sql(sql), *dims)

    @staticmethod
    def cross(*parts: DataFrame) -> Base:
        """All combinations of short value lists, such as a calendar."""
        df = reduce(DataFrame.crossJoin, parts)
        return Base(df, tuple(df.columns), unique=False)

    @staticmethod
    def inferred(df: DataFrame, *dims: str) -> Base:
        """Unique where Spark's own plan shows that the rows differ in ``dims`` (a grouping or a distinct on them)."""
        keys = df._jdf.queryExecution().optimizedPlan().distinctKeys().iterator()
        found = []
        while keys.hasNext():
            one, names = keys.next().iterator(), set()
            while one.hasNext():
                names.add(one.next().name())
            found.append(names)
        return Base(df, dims, unique=any(k <= set(dims) for k in found))

    # ---- changes
    def where(self, predicate: str | Column) -> Base:
        return replace(self, df=self.df.where(predicate), keys_of=None)

    def slice(self, dim: str, rolled_up: bool = True) -> Base:
        """The rows in which a dimension is rolled up, or is not."""
        bit = 1 << (len(self.dims) - 1 - self.dims.index(dim))
        return self.where((F.col(GID).bitwiseAND(bit) != 0) == rolled_up)

    def slices(self, dim: str) -> dict[str, Base]:
        """The two parts of a cube by whether a dimension is rolled up; their union is the cube."""
        return {"all": self.slice(dim), "values": self.slice(dim, rolled_up=False)}

    def pieces(self) -> list[tuple[int, tuple[str, ...], DataFrame]]:
        """(mask, kept dimensions, rows) of each granularity."""
        if self.gids is None:
            return [(0, self.dims, self.df)]
        return [(m, kept(self.dims, m), self.df.where(F.col(GID) == m)) for m in self.gids]


def mask(dims, keep) -> int:
    return sum(1 << (len(dims) - 1 - k) for k, d in enumerate(dims) if d not in keep)


def kept(dims, m: int) -> tuple[str, ...]:
    return tuple(d for k, d in enumerate(dims) if not m >> (len(dims) - 1 - k) & 1)


def render_all(df: DataFrame, dims: list[str], marker: str = "ALL") -> DataFrame:
    """Dimensions as text, with the marker where they are rolled up."""
    bit = {d: 1 << (len(dims) - 1 - k) for k, d in enumerate(dims)}
    return df.withColumns({d: F.when(F.col(GID).bitwiseAND(b) != 0, F.lit(marker)).otherwise(F.col(d).cast("string")) for d, b in bit.items()}).drop(GID)
