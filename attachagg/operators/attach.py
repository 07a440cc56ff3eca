"""The attach operator and its plans.

``attach`` hangs aggregates of matching detail rows on every base row. A plan is a base and a series of
phases; nothing runs until ``to_df``. Lowering a plan:

1. dependencies and passes (``plans.schedule``): independent phases of one detail are fused;
2. per phase the predicate is split into conjuncts: of the base alone (they decide whether a row's
   result counts, never whether the row stays), of the detail alone (pushed to its scan), equalities, and the rest;
3. a base of several granularities is taken apart, so that each piece has plain equalities;
4. per pass and set of equal keys a strategy:

   hash           no rest: aggregate the detail by its keys, then join the few groups to the base
   self           hash, where the base is just the detail's keys: the groups are the answer
   indexed_probe  a rest: join the detail with the base by equalities, then aggregate; Spark broadcasts
                  the base if it turns out small
   join           the same by shuffle
   probe          no equality: nested-loop join with the broadcast base
   range          a range on one detail column: bins make it an equality
   multipass      the base in pieces, one pass each; by equalities each pass reads only the detail rows of its piece
   sorted         hash, with groups made from sorted streams
   parallel       both sides dealt to ``parts`` workers by the equalities: each detail row goes to one of them

   Phases of one pass whose equalities differ only in constant offsets share one grouping: each group is
   emitted once per role, for the base row it serves. A phase that compares the detail with its own groups'
   aggregates rides along each row by a window instead of a join.

Rows of a base that may repeat are made distinct first, and the results joined back to every copy.
"""

from __future__ import annotations

import re
from collections.abc import Sequence
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.aggs import Agg
from ..functions.expr import Expr, all_of, any_of, conjuncts, date_range, equality
from ..plans.schedule import dependencies, layers
from .base import GID, Base, Detail, kept

D = "__d_"


STRATEGIES = ("auto", "hash", "probe", "indexed_probe", "join", "range", "multipass", "sorted", "parallel")


@dataclass(frozen=True)
class Options:
    fuse: bool = True
    pushdown: bool = True
    rollup: bool = True
    self_base: bool = True
    transfer: bool = True
    broadcast_rows: int = 1_000_000
    broadcast_bytes: int = 64_000_000
    strategy: str = "auto"
    #: One grouping for phases that differ in offsets only, and windows for phases over their own groups.
    shift: bool = True
    window: bool = True
    #: Base columns by whose equalities a probe is indexed; the other equalities are tested on what it finds.
    index_on: tuple[str, ...] | None = None
    #: Detail rows without a base row are dropped before they are aggregated.
    semi_reduce: bool = False
    #: Pieces of both sides in the parallel strategy.
    parts: int = 8
    #: Pieces of the base in the multipass strategy; None: as many as ``broadcast_rows`` asks for.
    pieces: int | None = None
    empty: str = "sql"  # or "initial": sums of empty match sets are 0


@dataclass(frozen=True, eq=False)
class Phase:
    detail: Detail
    aggs: tuple[Agg, ...]
    on: Expr
    name: str = ""
    strategy: str | None = None
    #: (low, high, value, width) for the range strategy: low <= value < high, bins of ``width``.
    bins: tuple[Expr, Expr, Expr, float] | None = None

    def names(self) -> list[str]:
        return [a.name(self.name) for a in self.aggs]

    def reads(self) -> set[str]:
        return {n for s, n in set().union(self.on.refs(), *(a.refs() for a in self.aggs)) if s == "B"}


@dataclass(eq=False)
class Split:
    """The conjuncts of a predicate by what they read."""

    base: list[Expr] = field(default_factory=list)
    detail: list[Expr] = field(default_factory=list)
    equal: list[tuple[Expr, Expr, bool]] = field(default_factory=list)
    rest: list[Expr] = field(default_factory=list)

    def family(self) -> str:
        return "|".join(sorted(f"{b.key()}={r.key()}{s}" for b, r, s in self.equal))


def split(on: Expr) -> Split:
    out = Split()
    for c in conjuncts(on):
        sides = c.sides()
        if c.kind in ("raw", "apply") or sides == "BR":
            if (eq := equality(c)) and c.kind == "bin":
                out.equal.append(eq)
            else:
                (out.detail if sides == "R" else out.base if sides == "B" else out.rest).append(c)
        elif sides == "R":
            out.detail.append(c)
        elif sides == "B":
            out.base.append(c)
        elif not (c.kind == "lit" and c.op is True):
            out.detail.append(c)  # a constant: false empties every match set
    return out


def ranges(conditions: list[Expr], detail: Detail) -> list[Expr]:
    """What conditions on a year say about its date."""
    return [r for c in conditions for y, d in detail.date_parts.items() if (r := date_range(c, y, d)) is not None]


def _own(name: str) -> Column:
    return F.col(f"`{name}`")


def _prefixed(name: str) -> Column:
    return F.col(f"`{D}{name}`")


class Plan:
    """A base and a series of phases over one or several details."""

    def __init__(self, base: Base, phases: Sequence[Phase] = (), options: Options | None = None):
        self.base, self.phases, self.options = base, tuple(phases), options or Options()

    # ---- building
    def attach(self, detail: Detail | DataFrame, aggs: Sequence[Agg], on: Expr, *, name: str = "", strategy: str | None = None, bins=None) -> Plan:
        d = detail if isinstance(detail, Detail) else Detail(detail)
        taken = {*self.base.df.columns, *(n for p in self.phases for n in p.names())}
        own, fixed = [], Phase(d, tuple(aggs), on, name)
        for a, n in zip(aggs, fixed.names(), strict=True):
            k = 2
            while (alias := n if k == 2 and n not in taken else f"{n}_{k}") in taken:
                k += 1
            taken.add(alias)
            own.append(a.named(alias))
        return Plan(self.base, (*self.phases, Phase(d, tuple(own), on, name, strategy, bins)), self.options)

    def with_options(self, **changes: object) -> Plan:
        return Plan(self.base, self.phases, replace(self.options, **changes))

    # ---- asking for less than all of it
    def where(self, condition: Expr) -> Answer:
        """The rows for which a condition on the base's and the phases' columns (``B``) holds."""
        return Answer(self).where(condition)

    def select(self, *columns: str) -> Answer:
        return Answer(self).select(*columns)

    def order_by(self, *columns: Column | str) -> Answer:
        return Answer(self).order_by(*columns)

    def limit(self, n: int) -> Answer:
        return Answer(self).limit(n)

    def as_detail(self, name: str) -> Detail:
        return Detail(self.to_df(), name)

    # ---- planning
    def passes(self) -> list[list[int]]:
        needs = dependencies([p.reads() for p in self.phases], [set(p.names()) for p in self.phases])
        return layers([id(p.detail) for p in self.phases], needs, self.options.fuse)

    def scan_count(self) -> int:
        """Passes over a detail, counted by phase sets that share their keys."""
        return sum(len({split(self.phases[i].on).family() for i in p}) for p in self.passes())

    def explain_text(self) -> str:
        out = [f"base {', '.join(self.base.dims)}" + (f" at {len(self.base.gids)} granularities" if self.base.gids else "")]
        for p in self.passes():
            names = ", ".join(self.phases[i].name or f"#{i}" for i in p)
            s = split(self.phases[p[0]].on)
            out.append(f"  pass over {self.phases[p[0]].detail.name}: {names}; {len(s.equal)} equalities, {len(s.rest)} other conjuncts; {self._strategy(p, s)}")
        return "\n".join(out)

    def _strategy(self, p: list[int], s: Split) -> str:
        asked = self.phases[p[0]].strategy or self.options.strategy
        if asked not in STRATEGIES:
            raise ValueError(f"unknown strategy {asked!r}; there are {', '.join(STRATEGIES)}")
        if asked != "auto":
            return asked
        if self.phases[p[0]].bins:
            return "range"
        return "hash" if not s.rest else "indexed_probe" if s.equal else "probe"

    # ---- lowering
    def to_df(self) -> DataFrame:
        base = self.base
        if (clash := _clashing(base.df.columns)) is not None:
            return self._renamed(clash)
        if not base.unique:
            plain = Plan(replace(base, df=base.df.distinct(), unique=True, row_key=tuple(base.df.columns)), self.phases, self.options)
            made = plain.to_df() if self.phases else base.df
            return _join_back(base.df, made, base.df.columns) if self.phases else base.df
        columns = [*base.df.columns, *(n for p in self.phases for n in p.names())]
        if base.gids and self.phases:
            if self.options.rollup and self.options.self_base and (rolled := self._rolled_up()) is not None:
                return rolled.select(*map(_own, columns))
            df = base.df
            for p in self.passes():
                df = self._by_level(df, p)
            return df.select(*map(_own, columns))
        if self.options.window and (made := self._windowed()) is not None:
            return made.select(*map(_own, columns))
        df = base.df
        for k, p in enumerate(self.passes()):
            if self.options.shift and (role := self._shifted(df, p, first=k == 0)) is not None:
                df = role
                continue
            families: dict[str, list[int]] = {}
            for i in p:
                families.setdefault(split(self.phases[i].on).family() + str(self.phases[i].strategy), []).append(i)
            for own in families.values():
                for some in _apart(self.phases, own):
                    df = Plan(base, some, self.options)._lower(df, list(range(len(some))), first=k == 0)
        return df.select(*map(_own, columns))

    def _renamed(self, clash: dict[str, str]) -> DataFrame:
        """The plan over a base whose columns don't have the names that plans make up, named back at the end."""
        base, back = self.base, {v: k for k, v in clash.items()}
        other = replace(
            base, df=base.df.withColumnsRenamed(clash), dims=tuple(clash.get(d, d) for d in base.dims), keys_of=None, row_key=base.row_key and tuple(clash.get(c, c) for c in base.row_key)
        )
        phases = tuple(
            replace(p, on=_on_base(p.on, clash), aggs=tuple(replace(a, args=tuple(_on_base(e, clash) for e in a.args)).named(n) for a, n in zip(p.aggs, p.names(), strict=True))) for p in self.phases
        )
        return Plan(other, phases, self.options).to_df().withColumnsRenamed(back)

    def _lower(self, df: DataFrame, own: list[int], first: bool) -> DataFrame:
        phases = [self.phases[i] for i in own]
        splits = [split(p.on) for p in phases]
        strategy = self._strategy(own, splits[0])
        if strategy == "multipass":
            return _multipass(df, self, own)
        if any(s.rest for s in splits) or strategy in ("probe", "indexed_probe", "join", "range"):
            return _joined(df, self.base, phases, splits, strategy, self.options)
        return _hashed(df, self.base, phases, splits, self.options, first and len(df.columns) == len(self.base.df.columns))

    def _windowed(self) -> DataFrame | None:
        """Two dependent passes over the detail's own groups in one exchange, where they are just that."""
        base, order = self.base, self.passes()
        if not self.options.self_base or base.keys_of is None or len(order) != 2 or any(p.detail is not base.keys_of or p.strategy not in (None, "auto", "hash") for p in self.phases):
            return None
        splits = [split(p.on) for p in self.phases]
        own = [(b.op, r.op) for b, r, _ in splits[0].equal if b.kind == "B" and r.kind == "R"]
        if sorted(own) != sorted((d, d) for d in base.dims) or any(s.family() != splits[0].family() or s.base for s in splits):
            return None
        if self.options.strategy != "auto" or any(a.cls not in ("distributive", "algebraic") or a.alone or a.fn in ("max_by", "min_by") for p in self.phases for a in p.aggs):
            return None
        if any(splits[i].rest for i in order[0]) or any(c.kind in ("raw", "apply") for s in splits for c in s.rest):
            return None
        before = {n: (a, splits[i].detail) for i in order[0] for a, n in zip(self.phases[i].aggs, self.phases[i].names(), strict=True)}
        if {n for i in order[1] for n in self.phases[i].reads()} - {*base.dims, *before} or {*before} & {*base.keys_of.df.columns}:
            return None
        same = [d for (b, r, safe) in splits[0].equal for d in (r.op,) if not safe]
        keyed = [~_dim(d, "R").is_null() for d in same]
        first = {n: (a, all_of([*keyed, *c])) for n, (a, c) in before.items()}
        then = {n: (a, all_of([*keyed, *splits[i].detail, *(_as_detail(c) for c in splits[i].rest)])) for i in order[1] for a, n in zip(self.phases[i].aggs, self.phases[i].names(), strict=True)}
        needed = {d for d in base.dims} | {c for p in self.phases for s, c in set().union(p.on.refs(), *(a.refs() for a in p.aggs)) if s == "R"}
        out = _ride_along(base.keys_of.df.select(*(_own(c) for c in base.keys_of.df.columns if c in needed)), base.dims, first, then)
        return _finish(out, self.phases, [Split() for _ in self.phases], self.options)

    def _shifted(self, df: DataFrame, own: list[int], first: bool) -> DataFrame | None:
        """One grouping for the phases of a pass whose equalities differ in constant offsets; each group is
        emitted once per role, under the key of the base row it serves."""
        phases = [self.phases[i] for i in own]
        splits = [split(p.on) for p in phases]
        if len(phases) < 2 or len({s.family() for s in splits}) < 2 or any(s.rest or not s.equal for s in splits) or any(not a.mergeable or a.alone for p in phases for a in p.aggs):
            return None
        if any(self._strategy([i], s) not in ("auto", "hash") or self.phases[i].strategy for i, s in zip(own, splits, strict=True)):
            return None
        keys = sorted({r.key() for _, r, _ in splits[0].equal})
        made = []
        for s in splits:
            by = {r.key(): (r, offset(b), safe) for b, r, safe in s.equal}
            if sorted(by) != keys or len(by) != len(s.equal) or any(o is None or safe for _, o, safe in by.values()):
                return None
            made.append([by[k] for k in keys])
        targets = [[o[0] for _, o, _ in m] for m in made]
        if any(t != targets[0] for t in targets) or len(set(targets[0])) != len(targets[0]):
            return None
        from .cube import finest

        detail = phases[0].detail
        rows = detail.df
        if (condition := _filter(phases, splits, self.options)) is not None:
            rows = rows.where(condition)
        aggs, names = [a for p in phases for a in p.aggs], [n for p in phases for n in p.names()]
        inside = [all_of(s.detail).col(_own, _own) if s.detail else None for p, s in zip(phases, splits, strict=True) for _ in p.aggs]
        held = rows.withColumns({f"__k{i}": r.col(_own, _own) for i, (r, _, _) in enumerate(made[0])})
        level = finest(held, [f"__k{i}" for i in range(len(keys))], aggs, names, inside)
        # Equal offsets share a role; a base of the detail's own keys has one too, and is not scanned again.
        shifts = [tuple(o[1] for _, o, _ in m) for m in made]
        nil = (0,) * len(keys)
        bare = [r.op for r, _, _ in made[0] if r.kind == "R"]
        is_self = self.options.self_base and first and condition is None and self.base.keys_of is detail and bare == targets[0] and sorted(bare) == sorted(self.base.dims)
        roles = list(dict.fromkeys([*([nil] if is_self else []), *shifts]))
        emitted = F.explode(F.array(*(F.struct(F.lit(i).alias("role"), *((_own(f"__k{k}") - F.lit(c) if c else _own(f"__k{k}")).alias(f"t{k}") for k, c in enumerate(role))) for i, role in enumerate(roles))))
        spread = level.withColumn("__at", emitted)
        served = [F.col("__at")[f"t{k}"].alias(f"__k{k}") for k in range(len(keys))]
        merged, at = [], 0
        for p, shift in zip(phases, shifts, strict=True):
            for a in p.aggs:
                mine = F.col("__at")["role"] == roles.index(shift)
                merged += [merge(F.when(mine, _own(f"__s_{names[at]}_{i}"))).alias(f"__s_{names[at]}_{i}") for i, (_, merge) in enumerate(a.states)]
                at += 1
        groups = spread.groupBy(*served).agg(*merged, F.max(F.col("__at")["role"] == 0).alias("__one"))
        groups = groups.where("__one") if is_self else groups
        values = [a.finish(*(_own(f"__s_{n}_{i}") for i in range(len(a.states)))).alias(n) for a, n in zip(aggs, names, strict=True)]
        groups = groups.select(*(_own(f"__k{k}") for k in range(len(keys))), *values)
        if is_self:
            known = [~_dim(t, "B").is_null() for t in targets[0]]
            named = groups.withColumnsRenamed({f"__k{k}": t for k, t in enumerate(targets[0])})
            return _finish(named, phases, [replace(s, base=[*s.base, *known]) for s in splits], self.options)
        match = [_own(t) == _own(f"__k{k}") for k, t in enumerate(targets[0])]
        out = df.join(groups, reduce(lambda x, y: x & y, match), "left").drop(*(f"__k{k}" for k in range(len(keys))))
        return _finish(out, phases, splits, self.options)

    def _levels_suffice(self, own: list[int]) -> bool:
        """Whether a pass asks only for mergeable aggregates of the cells that the base's dimensions name."""
        asked = [a for i in own for a in self.phases[i].aggs]
        if len(asked) > 1 and any(a.alone for a in asked):
            return False
        lifted = sorted(f"{_dim(d, 'B').key()}={_dim(d, 'R').key()}" for d in self.base.dims)
        for p in (self.phases[i] for i in own):
            s = split(p.on)
            if s.rest or s.base or sorted(f"{b.key()}={r.key()}" for b, r, _ in s.equal) != lifted or not all(a.mergeable for a in p.aggs):
                return False
        return True

    def _rolled_up(self) -> DataFrame | None:
        """All granularities of a cube of the detail itself from its finest level, where that is legal."""
        base = self.base
        if len(self.passes()) != 1 or base.keys_of is None or any(p.detail is not base.keys_of for p in self.phases) or not self._levels_suffice(self.passes()[0]):
            return None
        from .cube import levels_from_finest

        return levels_from_finest(base, self.phases, [split(p.on) for p in self.phases], self.options)

    def _by_level(self, df: DataFrame, own: list[int]) -> DataFrame:
        """One pass for a base of several granularities.

        Cells of the detail's own levels are made once, from the finest, and joined on the dimensions and the
        granularity; what needs more than that is attached to each granularity apart.
        """
        base, phases = self.base, tuple(self.phases[i] for i in own)
        if self.options.rollup and self._levels_suffice(own):
            from .cube import levels_from_finest

            splits = [split(p.on) for p in phases]
            detail = phases[0].detail
            if (condition := _filter(phases, splits, self.options)) is not None:
                detail = replace(detail, df=detail.df.where(condition))
            cells = levels_from_finest(replace(base, keys_of=detail), phases, splits, self.options)
            return _finish(_join_back(df, cells, [*base.dims, GID]), phases, [Split() for _ in phases], self.options)
        parts = []
        for m in base.gids:
            piece = replace(base, df=df.where(F.col(GID) == m), gids=None, keys_of=None, row_key=base.row_key and tuple(df.columns))
            parts.append(Plan(piece, tuple(replace(p, on=_at_level(p.on, base.dims, kept(base.dims, m))) for p in phases), self.options).to_df())
        return reduce(DataFrame.unionByName, parts)


@dataclass(frozen=True, eq=False)
class Answer:
    """A plan with selections, chosen columns, an order and a limit on top.

    An attach changes no base row, so conditions on the base alone go below it (``push_base_filter``), and phases
    whose columns nobody reads are left out (``drop_dead_phases``).
    """

    plan: Plan
    conditions: tuple[Expr, ...] = ()
    columns: tuple[str, ...] | None = None
    order: tuple[Column | str, ...] = ()
    rows: int | None = None

    def where(self, condition: Expr) -> Answer:
        if self.rows is not None:
            raise ValueError("a condition after a limit would choose among the limited rows")
        return replace(self, conditions=(*self.conditions, *conjuncts(condition)))

    def select(self, *columns: str) -> Answer:
        return replace(self, columns=columns)

    def order_by(self, *columns: Column | str) -> Answer:
        return replace(self, order=columns)

    def limit(self, n: int) -> Answer:
        return replace(self, rows=n)

    def push_base_filter(self) -> Answer:
        own = {*self.plan.base.df.columns}
        low = [c for c in self.conditions if c.kind not in ("raw", "apply") and {n for _, n in c.refs()} <= own]
        if not low:
            return self
        base = self.plan.base.where(all_of(low).col(_own, _own))
        return replace(self, plan=Plan(base, self.plan.phases, self.plan.options), conditions=tuple(c for c in self.conditions if not any(c is x for x in low)))

    def drop_dead_phases(self) -> Answer:
        """Phases that neither the answer nor a live later phase reads. An order by an expression keeps all."""
        if self.columns is None or any(not isinstance(o, str) for o in self.order):
            return self
        read = {*self.columns, *self.order, *(n for c in self.conditions for _, n in c.refs())}
        live: list[Phase] = []
        for p in reversed(self.plan.phases):
            if read & {*p.names()}:
                live.insert(0, p)
                read |= p.reads()
        return replace(self, plan=Plan(self.plan.base, live, self.plan.options))

    def to_df(self) -> DataFrame:
        a = self.push_base_filter().drop_dead_phases()
        df = a.plan.to_df()
        df = df.where(all_of([*a.conditions]).col(_own, _own)) if a.conditions else df
        df = df.orderBy(*a.order) if a.order else df
        df = df.limit(a.rows) if a.rows is not None else df
        return df.select(*map(_own, a.columns)) if a.columns is not None else df


#: Names that plans make up for columns of their own.
_MADE_UP = re.compile(r"__(k[0-9]+|b[0-9]+|bin|at|one|n|d_.*|s_.*)")


def _clashing(columns: Sequence[str]) -> dict[str, str] | None:
    """New names, free in the base, for columns that look like a plan's own; None if there are none."""
    out = {}
    for c in columns:
        if c != GID and _MADE_UP.fullmatch(c):
            name = f"_base{c}"
            while name in columns or name in out.values():
                name = f"_{name}"
            out[c] = name
    return out or None


def _on_base(e: Expr, names: dict[str, str]) -> Expr:
    """``e`` with the base's columns under other names."""
    if e.kind == "B":
        return Expr("B", names.get(e.op, e.op))
    return Expr(e.kind, e.op, tuple(_on_base(a, names) for a in e.args))


def _apart(phases: Sequence[Phase], own: list[int]) -> list[tuple[Phase, ...]]:
    """The phases of a pass; those with opaque aggregates, which Spark allows beside no other, one aggregate at a time."""
    plain, alone = [], []
    for p in (phases[i] for i in own):
        # Their names stay what they are beside the others.
        named = [a.named(n) for a, n in zip(p.aggs, p.names(), strict=True)]
        opaque = [a for a in named if a.alone]
        alone += [(replace(p, aggs=(a,)),) for a in opaque] if len(named) > len(opaque) or len(own) > 1 or len(opaque) > 1 else []
        rest = [a for a in named if not a.alone] if alone else named
        if rest:
            plain.append(replace(p, aggs=tuple(rest)))
    return [*([tuple(plain)] if plain else []), *alone]


def _dim(name: str, side: str) -> Expr:
    return Expr(side, name)


def _as_detail(e: Expr) -> Expr:
    """``e`` where the base's columns ride along the detail's rows."""
    return e.replace(lambda x: Expr("R", x.op) if x.kind == "B" else None)


def offset(b: Expr) -> tuple[str, int] | None:
    """(column, c) of a base side that is its column plus a whole constant."""
    c = 0
    while b.kind == "bin" and b.op in "+-" and b.args[1].kind == "lit" and isinstance(b.args[1].op, int):
        c += b.args[1].op if b.op == "+" else -b.args[1].op
        b = b.args[0]
    return (b.op, c) if b.kind == "B" else None


def in_order(rows: DataFrame, keys: Sequence[Column], aggs: Sequence[Column]) -> DataFrame:
    """Groups made from sorted streams, before the exchange and after it. Spark sorts only for states of
    changing size, so a text goes along; rows that come sorted by the keys are not sorted again."""
    groups = rows.groupBy(*keys).agg(*aggs, F.max(F.lit("")).alias("__s_order"))
    return groups.where(_own("__s_order").isNotNull()).drop("__s_order")


def _at_level(on: Expr, dims: tuple[str, ...], keep: tuple[str, ...]) -> Expr:
    """A predicate at one granularity: equalities with a rolled-up dimension hold for every row."""
    gone = set(dims) - set(keep)
    parts = []
    for c in conjuncts(on):
        eq = equality(c) if c.kind == "bin" else None
        if eq and {n for _, n in eq[0].refs()} & gone:
            continue
        parts.append(c)
    return all_of(parts)


def _filter(phases: Sequence[Phase], splits: list[Split], options: Options) -> Column | None:
    """What a detail row must satisfy to be of use to any of the phases."""
    if not options.pushdown or not all(s.detail for s in splits):
        return None
    detail = phases[0].detail
    whole = any_of([all_of(s.detail) for s in splits])
    # Ranges stand apart: scans take a disjunction only if they understand all of it.
    by_phase = [ranges(s.detail, detail) for s in splits]
    if all(by_phase):
        whole = whole & any_of([all_of(x) for x in by_phase])
    return whole.col(_own, _own)


def _empty(c: Column, a: Agg, options: Options) -> Column:
    value = a.empty_initial if options.empty == "initial" else a.empty
    return c if value is None else F.coalesce(c, F.lit(value))


def _inside(conditions: list[Expr], base, detail) -> Column | None:
    return all_of(conditions).col(base, detail) if conditions else None


def _finish(df: DataFrame, phases: Sequence[Phase], splits: list[Split], options: Options) -> DataFrame:
    """Values of empty match sets, and of rows that fail a condition on the base."""
    out = {}
    for p, s in zip(phases, splits, strict=True):
        for a, n in zip(p.aggs, p.names(), strict=True):
            c = _own(n)
            if s.base:
                c = F.when(all_of(s.base).col(_own, _own), c)
            out[n] = _empty(c, a, options)
    return df.withColumns(out)


def _hashed(df: DataFrame, base: Base, phases: Sequence[Phase], splits: list[Split], options: Options, first: bool) -> DataFrame:
    detail = phases[0].detail
    rows = detail.df
    condition = _filter(phases, splits, options)
    equal = splits[0].equal
    # The groups are the answer if the base is the set of keys of this very detail.
    plain = sorted((b.op, r.op) for b, r, _ in equal if b.kind == "B" and r.kind == "R")
    is_self = options.self_base and first and base.keys_of is detail and base.gids is None and base.unique and plain == sorted((d, d) for d in base.dims) and len(equal) == len(plain)
    if condition is not None and not is_self:
        rows = rows.where(condition)
    keys = [r.col(_own, _own).alias(f"__k{i}") for i, (_, r, _) in enumerate(equal)]
    aggs = [a.whole(*a.of(_own, _own, _inside(s.detail, _own, _own))).alias(n) for p, s in zip(phases, splits, strict=True) for a, n in zip(p.aggs, p.names(), strict=True)]
    if not aggs:
        return df
    strategy = phases[0].strategy or options.strategy
    if strategy == "parallel" and equal:
        rows = rows.repartition(options.parts, *(r.col(_own, _own) for _, r, _ in equal))
        df = df if is_self else df.repartition(options.parts, *(b.col(_own, _own) for b, _, _ in equal))
    if options.semi_reduce and equal and not is_self:
        named = [b.col(_own, _own).alias(f"__b{i}") for i, (b, _, _) in enumerate(equal)]
        hits = [r.col(_own, _own).eqNullSafe(_own(f"__b{i}")) if safe else r.col(_own, _own) == _own(f"__b{i}") for i, (_, r, safe) in enumerate(equal)]
        rows = rows.join(df.select(*named).distinct(), reduce(lambda x, y: x & y, hits), "left_semi")
    groups = in_order(rows, keys, aggs) if strategy == "sorted" and keys else rows.groupBy(*keys).agg(*aggs)
    if is_self:
        named = groups.withColumnsRenamed({f"__k{i}": b.op for i, (b, _, _) in enumerate(equal)})
        # A NULL key has its group, but by plain equality no matches.
        known = [~b.is_null() for b, _, safe in equal if not safe]
        return _finish(named, phases, [replace(s, base=[*s.base, *known]) for s in splits], options)
    if not equal:
        return _finish(df.crossJoin(F.broadcast(groups)), phases, splits, options)  # one row
    match = [b.col(_own, _own).eqNullSafe(_own(f"__k{i}")) if safe else b.col(_own, _own) == _own(f"__k{i}") for i, (b, _, safe) in enumerate(equal)]
    out = df.join(groups, reduce(lambda x, y: x & y, match), "left").drop(*(f"__k{i}" for i in range(len(equal))))
    return _finish(out, phases, splits, options)


def _needed(phases: Sequence[Phase], detail: Detail) -> list[str]:
    want = {n for p in phases for s, n in set().union(p.on.refs(), *(a.refs() for a in p.aggs)) if s == "R"}
    for p in phases:
        want |= {n for s, n in set().union(*(e.refs() for e in p.bins or () if isinstance(e, Expr))) if s == "R"} if p.bins else set()
    want |= {d for y, d in detail.date_parts.items() if y in want}
    return [c for c in detail.df.columns if c in want] or detail.df.columns[:1]


def _by_index(equal: list[tuple[Expr, Expr, bool]], options: Options) -> list[tuple[Expr, Expr, bool]]:
    """The equalities that a probe is indexed by."""
    return equal if options.index_on is None else [e for e in equal if {n for _, n in e[0].refs()} <= set(options.index_on)]


def _joined(df: DataFrame, base: Base, phases: Sequence[Phase], splits: list[Split], strategy: str, options: Options, pieces: int | None = None) -> DataFrame:
    """``pieces``: both sides are dealt into so many by the equalities, and each piece of the base is held by one task."""
    detail = phases[0].detail
    rows = detail.df
    if (condition := _filter(phases, splits, options)) is not None:
        rows = rows.where(condition)
    rows = rows.select(*(_own(c).alias(f"{D}{c}") for c in _needed(phases, detail)))
    keys = [*(base.row_key or base.dims)] if base.unique and base.gids is None else df.columns
    reads = {n for p in phases for n in p.reads()} | {n for p in phases for e in (p.bins or ())[:2] for _, n in e.refs()}
    side = df.select(*dict.fromkeys([*keys, *(c for c in df.columns if c in reads)]))
    every = splits[0].equal if strategy != "probe" else []
    equal = _by_index(every, options)
    beside = [e for e in every if not any(e is x for x in equal)]
    on = [b.col(_own, _prefixed).eqNullSafe(r.col(_own, _prefixed)) if safe else b.col(_own, _prefixed) == r.col(_own, _prefixed) for b, r, safe in equal]
    inside = []
    for s in splits:
        parts = [*s.rest, *s.base, *(s.detail if len(splits) > 1 or not options.pushdown else [])]
        # As ranges, so that Spark doesn't index by them after all.
        parts += [((b >= r) & (b <= r)) | (b.is_null() & r.is_null()) if safe else (b >= r) & (b <= r) for b, r, safe in beside]
        if strategy == "probe":
            parts += [b.same(r) if safe else b == r for b, r, safe in s.equal]
        inside.append(all_of(parts))
    if strategy == "range":
        low, high, value, width = phases[0].bins
        first, last = (F.floor(e.col(_own, _prefixed) / F.lit(width)).cast("long") for e in (low, high))
        side = side.withColumn("__bin", F.explode(F.when(first <= last, F.sequence(first, last))))
        rows = rows.withColumn("__at", F.floor(value.col(_own, _prefixed) / F.lit(width)).cast("long"))
        on.append(_own("__bin") == _own("__at"))
    some = any_of(inside).col(_own, _prefixed) if all(i.kind != "lit" or i.op is not True for i in inside) else None
    if some is not None:
        on.append(some)
    if pieces is not None:
        # Each task holds a piece of the base and streams its detail rows; unmatched base rows stay in the join, so nothing is joined back.
        held = df.repartition(pieces, *(b.col(_own, _prefixed) for b, _, _ in equal)).hint("shuffle_hash")
        rows = rows.withColumn("__one", F.lit(True)).repartition(pieces, *(r.col(_own, _prefixed) for _, r, _ in equal))
        both = rows.join(held, reduce(lambda x, y: x & y, on), "right")
        hits = [_own("__one") & i.col(_own, _prefixed) for i in inside]
        aggs = [a.whole(*a.of(_own, _prefixed, hit)).alias(n) for p, hit in zip(phases, hits, strict=True) for a, n in zip(p.aggs, p.names(), strict=True)]
        beside_keys = [F.first(_own(c)).alias(c) for c in df.columns if c not in keys]
        return _finish(both.groupBy(*map(_own, keys)).agg(*beside_keys, *aggs), phases, [replace(s, base=[]) for s in splits], options)
    # With an equality Spark itself broadcasts what turns out small; a nested loop has no other way.
    held = F.broadcast(side) if (strategy == "probe" or not on) and _small(side, options) else side
    held = held.hint("merge") if strategy == "join" and on else held
    both = rows.join(held, reduce(lambda x, y: x & y, on)) if on else rows.crossJoin(held)
    aggs = [
        a.whole(*a.of(_own, _prefixed, i.col(_own, _prefixed) if len(splits) > 1 else None)).alias(n)
        for p, i in zip(phases, inside, strict=True)
        for a, n in zip(p.aggs, p.names(), strict=True)
    ]
    found = both.groupBy(*map(_own, keys)).agg(*aggs)
    out = _join_back(df, found, keys)
    return _finish(out, phases, [replace(s, base=[]) for s in splits], options)


def _join_back(df: DataFrame, made: DataFrame, keys: Sequence[str]) -> DataFrame:
    """``df`` with the new columns of ``made``, by null-safe equality of the keys; every row of ``df`` once."""
    names = {k: f"__b{i}" for i, k in enumerate(keys)}
    other = made.select(*(_own(k).alias(v) for k, v in names.items()), *(_own(c) for c in made.columns if c not in df.columns))
    match = [_own(k).eqNullSafe(_own(v)) for k, v in names.items()]
    return df.join(other, reduce(lambda x, y: x & y, match), "left").drop(*names.values()) if match else df.crossJoin(other)


def _row_bytes(df: DataFrame) -> int:
    """Bytes of a row without its texts, which are measured."""
    return 8 + sum(16 for _ in df.schema.fields)


def _limit(df: DataFrame, options: Options) -> int:
    """How many rows of a base may be broadcast."""
    return max(1, min(options.broadcast_rows, options.broadcast_bytes // _row_bytes(df)))


def _small(df: DataFrame, options: Options) -> bool:
    """Whether a base is small enough to broadcast: counted up to the limit, no further, and texts by their lengths."""
    limit = _limit(df, options)
    texts = [F.coalesce(F.octet_length(_own(f.name)), F.lit(0)) for f in df.schema.fields if f.dataType.typeName() in ("string", "binary")]
    held = sum(texts, F.lit(0)).cast("long")
    n, size = df.limit(limit + 1).select(held.alias("__n")).agg(F.count(F.lit(1)), F.coalesce(F.sum("__n"), F.lit(0))).first()
    return n <= limit and size <= options.broadcast_bytes


def _multipass(df: DataFrame, plan: Plan, own: list[int]) -> DataFrame:
    """The base in ``pieces``, or in pieces of about ``broadcast_rows`` rows, each with a pass of its own.

    ``pieces`` asks for so many passes over the whole detail. Where their number follows from the base instead,
    and a plain equality tells which piece a detail row can match, the rows are dealt to the pieces: together
    the passes read the detail once, however many there are.
    """
    m = plan.options.pieces or max(1, -(-df.count() // plan.options.broadcast_rows))
    phases = [replace(plan.phases[i], strategy=None) for i in own]
    splits = [split(p.on) for p in phases]
    equal = _by_index(splits[0].equal, plan.options)
    # Spark deals null-safe keys in a form of its own, and runs opaque aggregates beside no others.
    if plan.options.pieces is None and m > 1 and equal and not any(safe for _, _, safe in equal) and not any(a.alone for p in phases for a in p.aggs):
        return _joined(df, plan.base, phases, splits, "multipass", plan.options, m)
    part = F.pmod(F.xxhash64(*map(_own, plan.base.dims)), F.lit(m))
    parts = [Plan(replace(plan.base, df=df.where(part == k), keys_of=None), phases, replace(plan.options, strategy="indexed_probe")).to_df() for k in range(m)]
    return reduce(DataFrame.unionByName, parts)


# ---------------------------------------------------------------- the functional form


def attach(base: Base, detail: Detail | DataFrame, aggs: Sequence[Agg], on: Expr, *, name: str = "", empty: str = "sql", strategy: str = "auto") -> DataFrame:
    """Every base row, with the aggregates of the detail rows for which ``on`` holds."""
    return Plan(base, options=Options(empty=empty, strategy=strategy)).attach(detail, aggs, on, name=name).to_df()


def attach_many(base: Base, detail: Detail | DataFrame, phases: dict[str, tuple[Sequence[Agg], Expr]], **options: object) -> DataFrame:
    """Several independent phases over one detail in one pass."""
    d = detail if isinstance(detail, Detail) else Detail(detail)
    plan = Plan(base, options=Options(**options))
    for name, (aggs, on) in phases.items():
        plan = plan.attach(d, aggs, on, name=name)
    return plan.to_df()


def variables(base: Base, detail: Detail | DataFrame, where: Column | str | None = None, **named: tuple[Sequence[Agg], Expr]) -> Plan:
    """Named groups of detail rows per base row; ``where`` selects detail rows for all of them."""
    d = detail if isinstance(detail, Detail) else Detail(detail)
    d = replace(d, df=d.df.where(where)) if where is not None else d
    plan = Plan(base)
    for name, (aggs, on) in named.items():
        plan = plan.attach(d, aggs, on, name=name)
    return plan


def reference_attach(base: Base, detail: Detail | DataFrame, aggs: Sequence[Agg], on: Expr, *, name: str = "", empty: str = "sql") -> DataFrame:
    """The same by plain algebra, for a distinct base: groups of the join, and unmatched rows with empty values."""
    d = detail if isinstance(detail, Detail) else Detail(detail)
    p = Phase(d, tuple(aggs), on, name)
    rows = d.df.select(*(_own(c).alias(f"{D}{c}") for c in d.df.columns))
    match = on.col(_own, _prefixed)
    keys = [*map(_own, base.df.columns)]
    hit = base.df.join(rows, match).groupBy(*keys).agg(*(a.whole(*a.of(_own, _prefixed, None)).alias(n) for a, n in zip(aggs, p.names(), strict=True)))
    kinds = dict(hit.dtypes)
    blank = [_empty(F.lit(None).cast(kinds[n]), a, Options(empty=empty)).alias(n) for a, n in zip(aggs, p.names(), strict=True)]
    return hit.unionByName(base.df.join(rows, match, "left_anti").select(*keys, *blank))


def attach_ranges(base: Base, detail: Detail, phases: Sequence[tuple[str, Sequence[Agg], Expr]], column: str, ranges: Sequence[tuple[object, object]], options: Options | None = None, transfer: bool = True) -> DataFrame:
    """The base in ranges [lo, hi] of a column, a series of passes for each. Where a predicate equates the column,
    or the column and an offset, with an expression of the detail, the pass reads that range of the expression only."""
    parts = []
    for lo, hi in ranges:
        rows = base.df.where(F.col(column).between(lo, hi))
        plan = Plan(replace(base, df=rows, keys_of=None), options=options)
        for name, aggs, on in phases:
            plan = plan.attach(detail, aggs, on & all_of(transferred(on, column, lo, hi)) if transfer else on, name=name)
        parts.append(plan.to_df())
    return reduce(DataFrame.unionByName, parts)


def transferred(on: Expr, column: str, lo: object, hi: object) -> list[Expr]:
    """What a range of a base column says about the detail rows that ``on`` lets match."""
    out = []
    for b, r, _ in split(on).equal:
        if (at := offset(b)) and at[0] == column:
            first, last = (v + at[1] if at[1] else v for v in (lo, hi))
            out += [r >= first, r <= last]
    return out


def attach_at_sites(base: Base, sites: dict[str, tuple[DataFrame, Sequence[Agg], Expr]]) -> DataFrame:
    """Each site aggregates its own piece for the base sent there; the few results are joined on the base's keys."""
    out = base.df
    for name, (df, aggs, on) in sites.items():
        made = Plan(replace(base, keys_of=None)).attach(Detail(df, name), aggs, on, name=name).to_df()
        out = _join_back(out, made, list(base.dims))
    return out


def window_attach(detail: Detail | DataFrame, dims: Sequence[str], first: dict[str, Agg], then: dict[str, tuple[Agg, Expr]]) -> DataFrame:
    """Two dependent phases over the detail's own groups in one shuffle: the first phase's values ride along each row."""
    from pyspark.sql import Window

    df = detail.df if isinstance(detail, Detail) else detail
    w = Window.partitionBy(*dims)
    held = df.withColumns({n: a.whole(*a.of(_own, _own, None)).over(w) if len(a.states) < 2 else a.finish(*(make(*a.of(_own, _own, None)).over(w) for make, _ in a.states)) for n, a in first.items()})
    aggs = [F.first(n).alias(n) for n in first] + [a.whole(*a.of(_own, _own, on.col(_own, _own))).alias(n) for n, (a, on) in then.items()]
    return held.groupBy(*dims).agg(*aggs)


def _ride_along(rows: DataFrame, dims: Sequence[str], first: dict[str, tuple[Agg, Expr]], then: dict[str, tuple[Agg, Expr]]) -> DataFrame:
    """Two dependent phases over a detail's own groups, whose rows Spark sorts by the group once."""
    from pyspark.sql import Window

    w = Window.partitionBy(*map(_own, dims))

    def over(a: Agg, on: Expr) -> Column:
        values = a.of(_own, _own, None if on.kind == "lit" else on.col(_own, _own))
        return a.finish(*(make(*values).over(w) for make, _ in a.states)) if a.fn in ("avg", "corr") else a.whole(*values).over(w)

    held = rows.withColumns({n: over(a, on) for n, (a, on) in first.items()})
    aggs = [F.first(_own(n)).alias(n) for n in first]
    aggs += [a.whole(*a.of(_own, _own, None if on.kind == "lit" else on.col(_own, _own))).alias(n) for n, (a, on) in then.items()]
    return held.groupBy(*map(_own, dims)).agg(*aggs)


def kept_dims(base: Base, m: int) -> tuple[str, ...]:
    return kept(base.dims, m)


__all__ = ["GID", "Answer", "Options", "Phase", "Plan", "attach", "attach_at_sites", "attach_many", "attach_ranges", "reference_attach", "split", "variables", "window_attach"]
