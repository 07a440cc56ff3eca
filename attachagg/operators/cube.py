"""Cubes: all, or chosen, granularities of one detail.

naive     every level from the detail
builtin   Spark's own cube (each row expanded before the first aggregation)
lattice   the finest level once, every other from its smallest computed parent
paths     levels chained along shared sort orders; the lattice becomes a tree by matching levels
divide    the detail dealt by one dimension, all levels that keep it computed where the rows are
expand    the built-in cube over the finest level: few rows to expand

Aggregates travel as states and are finished at the end, so all methods but naive and builtin need
mergeable ones; for others they raise ValueError.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce
from itertools import combinations
from math import comb

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.aggs import Agg
from ..functions.expr import all_of
from .base import GID, Base, Detail, kept, mask

Sets = Sequence[tuple[str, ...]]


def subsets(dims: Sequence[str]) -> list[tuple[str, ...]]:
    return [s for n in range(len(dims), -1, -1) for s in combinations(dims, n)]


def _own(n: str):
    return F.col(f"`{n}`")


# ---------------------------------------------------------------- states


def _names(aggs: Sequence[Agg]) -> list[str]:
    return [a.name("") for a in aggs]


def _check(aggs: Sequence[Agg]) -> None:
    bad = [a.fn for a in aggs if not a.mergeable]
    if bad:
        raise ValueError(f"no coarser level can be made from a finer one of {', '.join(bad)}")


def finest(detail: DataFrame, dims: Sequence[str], aggs: Sequence[Agg], names: Sequence[str], inside=None) -> DataFrame:
    """States of the finest level."""
    inside = inside or [None] * len(aggs)
    cols = [make(*a.of(_own, _own, w)).alias(f"__s_{n}_{i}") for a, n, w in zip(aggs, names, inside, strict=True) for i, (make, _) in enumerate(a.states)]
    return detail.groupBy(*map(_own, dims)).agg(*cols)


def coarser(level: DataFrame, keep: Sequence[str], aggs: Sequence[Agg], names: Sequence[str]) -> DataFrame:
    """States of a coarser level from those of a finer one."""
    cols = [merge(_own(f"__s_{n}_{i}")).alias(f"__s_{n}_{i}") for a, n in zip(aggs, names, strict=True) for i, (_, merge) in enumerate(a.states)]
    out = level.groupBy(*map(_own, keep)).agg(*cols)
    # Of no rows at all there is no grand total either.
    return out if keep else out.join(level.limit(1).select(F.lit(1).alias("__any")), F.lit(True), "left_semi")


def finished(level: DataFrame, dims: Sequence[str], keep: Sequence[str], aggs: Sequence[Agg], names: Sequence[str], kinds: dict[str, str]) -> DataFrame:
    cols = [(_own(d) if d in keep else F.lit(None).cast(kinds[d])).alias(d) for d in dims]
    made = [a.finish(*(_own(f"__s_{n}_{i}") for i in range(len(a.states)))).alias(n) for a, n in zip(aggs, names, strict=True)]
    return level.select(*cols, F.lit(mask(dims, keep)).cast("long").alias(GID), *made)


def _kinds(df: DataFrame) -> dict[str, str]:
    return dict(df.dtypes)


# ---------------------------------------------------------------- planners (driver only; sizes are numbers of rows)


def estimated_rows(detail: DataFrame, dims: Sequence[str]) -> dict[tuple[str, ...], int]:
    """Rows of every level by sketches of distinct combinations, in one pass over the detail."""
    sets = [s for s in subsets(dims) if s]
    got = detail.agg(*(F.approx_count_distinct(F.struct(*map(_own, s)), 0.05).alias(f"c{i}") for i, s in enumerate(sets))).first()
    return {(): 1, **{s: max(1, got[i]) for i, s in enumerate(sets)}}


def guessed_rows(dims: Sequence[str]) -> dict[tuple[str, ...], int]:
    """Without sizes: fewer dimensions, fewer rows."""
    return {s: 10 ** len(s) for s in subsets(dims)}


def smallest_parents(dims: Sequence[str], rows: dict[tuple[str, ...], int], wanted: Sets | None = None) -> list[tuple[tuple[str, ...], tuple[str, ...] | None]]:
    """(level, parent) in order of computation; the parent is the computed superset with fewest rows."""
    todo = list(dict.fromkeys(tuple(d for d in dims if d in s) for s in (wanted or subsets(dims))))
    top = tuple(d for d in dims if any(d in s for s in todo))
    if top not in todo:
        todo.insert(0, top)
    todo.sort(key=lambda s: (-len(s), s))
    done: list[tuple[str, ...]] = []
    out = []
    for s in todo:
        parents = [p for p in done if set(s) < set(p)]
        out.append((s, min(parents, key=lambda p: (rows[p], p)) if parents else None))
        done.append(s)
    return out


def helpers(dims: Sequence[str], rows: dict[tuple[str, ...], int], wanted: Sets) -> list[tuple[str, ...]]:
    """Levels worth computing though not asked for: each lowers the summed rows read from parents."""

    def cost(sets) -> int:
        return sum(rows[p] for _, p in smallest_parents(dims, rows, sets) if p is not None)

    chosen = [tuple(d for d in dims if d in s) for s in wanted]
    extra: list[tuple[str, ...]] = []
    while True:
        best = min((s for s in subsets(dims) if s and s not in chosen + extra), key=lambda s: cost([*chosen, *extra, s]), default=None)
        if best is None or cost([*chosen, *extra, best]) >= cost([*chosen, *extra]):
            return extra
        extra.append(best)


def sort_tree(dims: Sequence[str], rows: dict[tuple[str, ...], int]) -> list[tuple[tuple[str, ...], tuple[str, ...] | None, bool]]:
    """(level, parent, pipelined) of all levels: a level hands its sort order to at most one child.

    Between neighbouring ranks a child takes either the free sorted stream of a parent (cost: its rows)
    or a new sort or hash of one (cost: twice that). Pairs are chosen by augmenting paths of
    minimum cost.
    """
    out: list[tuple[tuple[str, ...], tuple[str, ...] | None, bool]] = [(tuple(dims), None, False)]
    for n in range(len(dims) - 1, -1, -1):
        children = list(combinations(dims, n))
        parents = list(combinations(dims, n + 1))
        pairs = _matching(children, parents, rows)
        for c in children:
            free = pairs.get(c)
            p = free or min((p for p in parents if set(c) < set(p)), key=lambda p: (rows[p], p))
            out.append((c, p, free is not None))
    return out


def _matching(children, parents, rows):
    """Child -> parent with the greatest saved cost; small lattices, so plain successive paths do."""
    pair: dict[tuple[str, ...], tuple[str, ...]] = {}
    for c in sorted(children, key=lambda c: -max(rows[p] for p in parents if set(c) < set(p))):
        seen: set[tuple[str, ...]] = set()

        def seek(child) -> bool:
            for p in sorted((p for p in parents if set(child) < set(p)), key=lambda p: (rows[p], p)):
                if p in seen:
                    continue
                seen.add(p)
                holder = next((x for x, y in pair.items() if y == p), None)
                if holder is None or seek(holder):
                    pair[child] = p
                    return True
            return False

        seek(c)
    return pair


def paths(tree) -> list[list[tuple[str, ...]]]:
    """Chains of levels that share one sort order, finest first."""
    free = {p: c for c, p, pipelined in tree if pipelined}
    heads = [c for c, _, pipelined in tree if not pipelined]
    out = []
    for h in heads:
        chain = [h]
        while chain[-1] in free:
            chain.append(free[chain[-1]])
        out.append(chain)
    return out


def min_paths(n: int) -> int:
    """The least number of sort orders that serve a full cube of n dimensions."""
    return comb(n, n // 2)


def path_stats(dims: Sequence[str], rows: dict[tuple[str, ...], int] | None = None) -> dict[str, int]:
    """Sorts (or hashes) and pipelined levels of the planned cube."""
    tree = sort_tree(dims, rows or guessed_rows(dims))
    found = paths(tree)
    return {"levels": len(tree), "sorts": len(found), "pipelined": sum(len(p) - 1 for p in found), "least_sorts": min_paths(len(dims))}


# ---------------------------------------------------------------- methods


def cube_naive(detail: DataFrame, dims: Sequence[str], aggs: Sequence[Agg], sets: Sets | None = None) -> DataFrame:
    kinds, names = _kinds(detail), _names(aggs)
    parts = []
    for s in sets or subsets(dims):
        level = detail.groupBy(*map(_own, s)).agg(*(a.whole(*a.of(_own, _own, None)).alias(n) for a, n in zip(aggs, names, strict=True)))
        level = level if s else level.join(detail.limit(1).select(F.lit(1).alias("__any")), F.lit(True), "left_semi")
        parts.append(level.select(*((_own(d) if d in s else F.lit(None).cast(kinds[d])).alias(d) for d in dims), F.lit(mask(dims, s)).cast("long").alias(GID), *map(_own, names)))
    return reduce(DataFrame.unionByName, parts)


def cube_builtin(detail: DataFrame, dims: Sequence[str], aggs: Sequence[Agg]) -> DataFrame:
    made = [a.whole(*a.of(_own, _own, None)).alias(n) for a, n in zip(aggs, _names(aggs), strict=True)]
    return detail.cube(*map(_own, dims)).agg(F.grouping_id().cast("long").alias(GID), *made)


def cube_expand(detail: DataFrame, dims: Sequence[str], aggs: Sequence[Agg]) -> DataFrame:
    _check(aggs)
    names = _names(aggs)
    return _expanded(finest(detail, dims, aggs, names), dims, aggs, names, subsets(dims))


def _expanded(top: DataFrame, dims: Sequence[str], aggs: Sequence[Agg], names: Sequence[str], sets: Sets) -> DataFrame:
    """All wanted levels in one exchange: the finest level's few rows are expanded and merged."""
    merged = [merge(_own(f"__s_{n}_{i}")).alias(f"__s_{n}_{i}") for a, n in zip(aggs, names, strict=True) for i, (_, merge) in enumerate(a.states)]
    all_ = top.groupingSets([[_own(d) for d in s] for s in sets], *map(_own, dims)).agg(F.grouping_id().cast("long").alias(GID), *merged)
    return all_.select(*map(_own, dims), GID, *(a.finish(*(_own(f"__s_{n}_{i}") for i in range(len(a.states)))).alias(n) for a, n in zip(aggs, names, strict=True)))


def _from_tree(top: DataFrame, order, dims, aggs, names, kinds, wanted) -> DataFrame:
    levels: dict[tuple[str, ...], DataFrame] = {}
    for s, p in order:
        levels[s] = top if p is None else coarser(levels[p], s, aggs, names)
    return reduce(DataFrame.unionByName, [finished(levels[s], dims, s, aggs, names, kinds) for s in wanted])


def cube_lattice(detail: DataFrame, dims: Sequence[str], aggs: Sequence[Agg], sets: Sets | None = None, rows: dict[tuple[str, ...], int] | None = None, keep=None) -> DataFrame:
    """Each level from its smallest parent. ``keep`` stores the finest level (a function of a DataFrame) where
    it is worth more than computing it once per branch."""
    _check(aggs)
    names, kinds = _names(aggs), _kinds(detail)
    order = smallest_parents(dims, rows or guessed_rows(dims), sets)
    top = finest(detail, order[0][0], aggs, names)
    wanted = [tuple(d for d in dims if d in s) for s in (sets or subsets(dims))]
    return _from_tree(keep(top) if keep else top, order, dims, aggs, names, kinds, wanted)


def subcubes_lattice(detail: DataFrame, dims: Sequence[str], aggs: Sequence[Agg], sets: Sets, rows: dict[tuple[str, ...], int] | None = None) -> DataFrame:
    """Chosen levels, with helper levels where they save work."""
    rows = rows or guessed_rows(dims)
    extra = helpers(dims, rows, sets)
    _check(aggs)
    names, kinds = _names(aggs), _kinds(detail)
    order = smallest_parents(dims, rows, [*sets, *extra])
    top = finest(detail, order[0][0], aggs, names)
    return _from_tree(top, order, dims, aggs, names, kinds, [tuple(d for d in dims if d in s) for s in sets])


def cube_paths(detail: DataFrame, dims: Sequence[str], aggs: Sequence[Agg], rows: dict[tuple[str, ...], int] | None = None, edge: str = "sort") -> DataFrame:
    """Levels along shared sort orders. With ``edge`` sort the head of a path is range-dealt and sorted once, and
    each further level of the path aggregates an ordered, co-located stream; with hash it is aggregated anew."""
    _check(aggs)
    names, kinds = _names(aggs), _kinds(detail)
    tree = sort_tree(dims, rows or guessed_rows(dims))
    parent = {c: p for c, p, _ in tree}
    top = finest(detail, dims, aggs, names)
    levels: dict[tuple[str, ...], DataFrame] = {}
    for chain in sorted(paths(tree), key=lambda c: -len(c[0])):
        head = chain[0]
        level = top if parent[head] is None else coarser(levels[parent[head]], head, aggs, names)
        # The order of the path: what its last level keeps comes first.
        order = [*(d for k in range(len(chain) - 1, 0, -1) for d in chain[k] if d not in (chain[k + 1] if k + 1 < len(chain) else ())), *(d for d in head if len(chain) < 2 or d not in chain[1])]
        lead = [d for d in order if d in chain[-1]] or order[:1]
        if edge == "sort" and lead:
            level = level.repartition(*map(_own, lead)).sortWithinPartitions(*map(_own, order))
        levels[head] = level
        for s in chain[1:]:
            levels[s] = coarser(levels[parent[s]], s, aggs, names)
    return reduce(DataFrame.unionByName, [finished(levels[s], dims, s, aggs, names, kinds) for s in subsets(dims)])


def cube_divide(detail: DataFrame, dims: Sequence[str], aggs: Sequence[Agg], pick: str | None = None, rows: dict[tuple[str, ...], int] | None = None) -> DataFrame:
    """The finest level dealt once by one dimension (``pick``, else the one with most values by ``rows``, else the
    first); the levels that keep it need no further exchange, the others are rolled up from them. Raw rows are
    aggregated before they are dealt, so a frequent value moves its cells, not its rows."""
    _check(aggs)
    names, kinds = _names(aggs), _kinds(detail)
    by = pick or (max(dims, key=lambda d: (rows or guessed_rows(dims))[(d,)]))
    top = finest(detail, dims, aggs, names).repartition(_own(by))
    with_it = [s for s in subsets(dims) if by in s]
    levels = {tuple(dims): top}
    for s in with_it[1:]:
        p = min((p for p in levels if set(s) < set(p)), key=lambda p: (len(p), p))
        levels[s] = coarser(levels[p], s, aggs, names)
    for s in subsets(dims):
        if by not in s:
            levels[s] = coarser(levels[tuple(d for d in dims if d in s or d == by)], s, aggs, names)
    return reduce(DataFrame.unionByName, [finished(levels[s], dims, s, aggs, names, kinds) for s in subsets(dims)])


METHODS = {"naive": cube_naive, "builtin": cube_builtin, "expand": cube_expand, "lattice": cube_lattice, "paths": cube_paths, "divide": cube_divide}


def levels_from_finest(base: Base, phases, splits, options) -> DataFrame:
    """All granularities of a base made of its detail's own keys, for fused mergeable phases.

    Phases with conditions leave cells without a match, so conditions go into the states, not the scan.
    """
    detail: Detail = base.keys_of
    aggs = [a for p in phases for a in p.aggs]
    names = [n for p in phases for n in p.names()]
    inside = [all_of(s.detail).col(_own, _own) if s.detail else None for p, s in zip(phases, splits, strict=True) for _ in p.aggs]
    sets = [kept(base.dims, m) for m in base.gids]
    order = smallest_parents(base.dims, guessed_rows(base.dims), sets)
    top = finest(detail.df, order[0][0], aggs, names, inside)
    if order[0][0] == tuple(base.dims) and len(sets) > 1:
        out = _expanded(top, base.dims, aggs, names, sets)
    else:
        out = _from_tree(top, order, base.dims, aggs, names, _kinds(detail.df), sets)
    empty = {n: F.coalesce(_own(n), F.lit(v)) for a, n in zip(aggs, names, strict=True) if (v := a.empty_initial if options.empty == "initial" else a.empty) is not None}
    return out.withColumns(empty)


def rollup_from(fine: DataFrame, fine_dims: Sequence[str], keep: Sequence[str], aggs: Sequence[Agg], detail: DataFrame | None = None) -> DataFrame:
    """A coarser level from finished values of distributive aggregates at a finer level.

    ``detail``: where the finer rows don't come from the detail's own keys, it is checked that each detail
    row has its finer row; else a coarse total would lose rows, and ValueError is raised.
    """
    if any(a.cls != "distributive" or a.fn in ("max_by", "min_by") for a in aggs):
        raise ValueError("only distributive aggregates can be rolled up from finished values")
    if detail is not None:
        coarse_ones = fine.select(*(_own(k).alias(f"__c_{k}") for k in keep)).distinct()
        inside = detail
        if keep:
            inside = detail.join(coarse_ones, reduce(lambda a, b: a & b, [_own(k).eqNullSafe(_own(f"__c_{k}")) for k in keep]), "left_semi")
        other = fine.select(*(_own(d).alias(f"__f_{d}") for d in fine_dims)).distinct()
        if inside.join(other, reduce(lambda a, b: a & b, [_own(d).eqNullSafe(_own(f"__f_{d}")) for d in fine_dims]), "left_anti").take(1):
            raise ValueError("the finer level lacks combinations that the detail has")
    merged = [a.states[0][1](_own(n)).alias(n) for a, n in zip(aggs, _names(aggs), strict=True)]
    return fine.groupBy(*map(_own, keep)).agg(*merged)
