"""What the operator is compared with: the same answers in plain SQL, as an engine without it needs them."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.aggs import Agg
from ..functions.expr import Expr
from .attach import in_order, variables
from .base import GID, Base, Detail, mask
from .cube import _own, cube_builtin, subsets


def baseline_subqueries(sales: DataFrame, key: str, pivot: str, values: Sequence[str], measure: str) -> DataFrame:
    """One filtered group-by per pivot value, outer-joined to the list of keys."""
    out = sales.select(key).distinct()
    for i, v in enumerate(values):
        one = sales.where(F.col(pivot) == v).groupBy(key).agg((F.sum(measure).cast("double") / F.count(measure)).alias(f"avg_{i}"))
        out = out.join(one, key, "left")
    return out


def baseline_pivot(sales: DataFrame, key: str, pivot: str, values: Sequence[str], measure: str) -> DataFrame:
    made = sales.groupBy(key).pivot(pivot, list(values)).agg(F.sum(measure).cast("double") / F.count(measure))
    return made.toDF(key, *(f"avg_{i}" for i in range(len(values))))


def baseline_group_join_group(sales: DataFrame, dims: Sequence[str], measure: str) -> DataFrame:
    """Rows above their group's average: each granularity is grouped, joined back to all rows, grouped again."""
    kinds, parts = dict(sales.dtypes), []
    for s in subsets(dims):
        groups = sales.groupBy(*map(_own, s)).agg((F.sum(measure).cast("double") / F.count(measure)).alias("__avg"))
        names = {d: f"__g_{d}" for d in s}
        groups = groups.withColumnsRenamed(names)
        both = sales.crossJoin(groups) if not s else sales.join(groups, [_own(d).eqNullSafe(_own(n)) for d, n in names.items()])
        again = both.groupBy(*map(_own, s)).agg(F.count_if(_own(measure) > _own("__avg")).alias("n_above"))
        parts.append(again.select(*((_own(d) if d in s else F.lit(None).cast(kinds[d])).alias(d) for d in dims), F.lit(mask(dims, s)).cast("long").alias(GID), "n_above"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def baseline_recube(sales: DataFrame, dims: Sequence[str], first: Sequence[Agg], second: Sequence[Agg]) -> DataFrame:
    """A cube tied to its aggregates: for another one the whole cube is made again, and both are joined."""
    one, two = cube_builtin(sales, dims, first), cube_builtin(sales, dims, second)
    names = {c: f"__o_{c}" for c in [*dims, GID]}
    other = two.withColumnsRenamed(names)
    match = [_own(c).eqNullSafe(_own(n)) for c, n in names.items()]
    return one.join(other, match).drop(*names.values())


def baseline_groupby_hash(detail: DataFrame, dims: Sequence[str], aggs: Sequence[Agg]) -> DataFrame:
    """Conventional grouping: only for a base that is the detail's own groups."""
    return detail.groupBy(*map(_own, dims)).agg(*(a.whole(*a.of(_own, _own, None)).alias(a.name("")) for a in aggs))


def baseline_groupby_sort(detail: DataFrame, dims: Sequence[str], aggs: Sequence[Agg]) -> DataFrame:
    """The same from sorted streams."""
    return in_order(detail, [*map(_own, dims)], [a.whole(*a.of(_own, _own, None)).alias(a.name("")) for a in aggs])


def baseline_grouping_variables(detail: DataFrame, dims: Sequence[str], **named: tuple[Sequence[Agg], Expr]) -> DataFrame:
    """Named groups of rows as a language has them that knows group-by bases only: no other base can be given."""
    d = Detail(detail)
    return variables(Base.group_by(d, *dims), d, **named).to_df()


def baseline_sql_neighbour_months(sales: DataFrame, key: str, year: int) -> DataFrame:
    """Rows between the averages of the months before and after, as one SQL statement of several blocks."""
    name = "__neighbour_rows"
    sales.where(F.col("year") == year).createOrReplaceTempView(name)
    return sales.sparkSession.sql(f"""
        WITH monthly AS (SELECT {key}, month, CAST(sum(cents) AS DOUBLE) / count(cents) AS mean FROM {name} GROUP BY {key}, month),
        bounds AS (
          SELECT g.{key}, g.month, p.mean AS before, n.mean AS after FROM (SELECT DISTINCT {key}, month FROM {name}) g
          LEFT JOIN monthly p ON p.{key} = g.{key} AND p.month = g.month - 1 LEFT JOIN monthly n ON n.{key} = g.{key} AND n.month = g.month + 1
        ), hits AS (
          SELECT s.{key}, s.month, count(*) AS n FROM {name} s JOIN bounds b ON s.{key} = b.{key} AND s.month = b.month
          WHERE s.cents > b.before AND s.cents < b.after GROUP BY s.{key}, s.month
        )
        SELECT b.{key}, b.month, b.before, b.after, coalesce(h.n, 0) AS n_between FROM bounds b LEFT JOIN hits h ON h.{key} = b.{key} AND h.month = b.month""")
