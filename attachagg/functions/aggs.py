"""Aggregates, classed by what may be done with their parts.

distributive and algebraic functions and sketches have states that merge, so a coarse level can be made
from a finer one; holistic and opaque functions need all values of a match set.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column
from pyspark.sql import functions as F

from .expr import Expr, R, wrap

MERGEABLE = ("distributive", "algebraic", "sketch")


@dataclass(frozen=True, eq=False)
class Agg:
    fn: str
    args: tuple[Expr, ...]
    cls: str
    #: From the argument columns (already NULL outside the match set) to the aggregate.
    whole: Callable[..., Column]
    #: States as (from arguments, from states of finer levels), and the result from merged states.
    states: tuple[tuple[Callable[..., Column], Callable[[Column], Column]], ...] = ()
    finish: Callable[..., Column] | None = None
    alias: str | None = None
    empty: object = None
    empty_initial: object = None
    #: Spark runs it beside no other aggregate (Python functions).
    alone: bool = False

    def named(self, alias: str) -> Agg:
        return replace(self, alias=alias)

    def name(self, phase: str) -> str:
        cols = "_".join(n for a in self.args for _, n in sorted(a.refs()))
        return self.alias or "_".join(x for x in (self.fn, phase, cols) if x)

    def refs(self) -> set[tuple[str, str]]:
        return set().union(*(a.refs() for a in self.args)) if self.args else set()

    @property
    def mergeable(self) -> bool:
        return self.cls in MERGEABLE

    def of(self, base, detail, inside: Column | None) -> list[Column]:
        """The argument columns, NULL where ``inside`` is not true."""
        cols = [a.col(base, detail) for a in self.args] or [F.lit(1)]
        return [F.when(inside, c) if inside is not None else c for c in cols]


def _distributive(fn: str, arg: object, make, merge, empty=None, initial=None) -> Agg:
    args = () if arg is None else (_arg(arg),)
    return Agg(fn, args, "distributive", make, ((make, merge),), lambda s: s, None, empty, empty if initial is None else initial)


def _arg(a: object) -> Expr:
    return R(a) if isinstance(a, str) else wrap(a)


def _zero(c: Column) -> Column:
    return F.coalesce(F.sum(c), F.lit(0).cast("long"))


def count(arg: object = None) -> Agg:
    return _distributive("count", arg, F.count, _zero, 0)


def count_if(pred: Expr) -> Agg:
    return Agg("count_if", (pred,), "distributive", F.count_if, ((F.count_if, _zero),), lambda s: s, None, 0, 0)


def sum_(arg: object) -> Agg:
    return _distributive("sum", arg, F.sum, F.sum, None, 0)


def min_(arg: object) -> Agg:
    return _distributive("min", arg, F.min, F.min)


def max_(arg: object) -> Agg:
    return _distributive("max", arg, F.max, F.max)


def bool_and(arg: object) -> Agg:
    return _distributive("bool_and", arg, F.bool_and, F.bool_and)


def bool_or(arg: object) -> Agg:
    return _distributive("bool_or", arg, F.bool_or, F.bool_or)


def _ratio(s: Column, n: Column) -> Column:
    return F.try_divide(s.cast("double"), n.cast("double"))


def avg(arg: object) -> Agg:
    """The sum as a double over the count."""
    return Agg("avg", (_arg(arg),), "algebraic", lambda x: _ratio(F.sum(x), F.count(x)), ((F.sum, F.sum), (F.count, _zero)), _ratio)


def _variance(n: Column, s: Column, q: Column) -> Column:
    n, s, q = n.cast("double"), s.cast("double"), q.cast("double")
    return F.when(n > 1, F.greatest((q - s * s / n) / (n - 1), F.lit(0.0)))


def var_samp(arg: object) -> Agg:
    square = (lambda x: F.sum(x.cast("double") * x.cast("double")), F.sum)
    return Agg("var_samp", (_arg(arg),), "algebraic", F.var_samp, ((F.count, _zero), (lambda x: F.sum(x.cast("double")), F.sum), square), _variance)


def stddev(arg: object) -> Agg:
    v = var_samp(arg)
    return replace(v, fn="stddev", whole=F.stddev_samp, finish=lambda *s: F.sqrt(_variance(*s)))


def _both(x: Column, y: Column, value: Column) -> Column:
    return F.when(x.isNotNull() & y.isNotNull(), value)


def _moments(*of: str) -> tuple:
    """States over the rows that have both values: their number and the asked sums, as doubles."""
    values = {"x": lambda x, y: x, "y": lambda x, y: y, "xy": lambda x, y: x * y, "xx": lambda x, y: x * x, "yy": lambda x, y: y * y}

    def summed(v):
        return lambda x, y: F.sum(_both(x, y, v(x.cast("double"), y.cast("double"))))

    return ((lambda x, y: F.count(_both(x, y, F.lit(1))), _zero), *((summed(values[k]), F.sum) for k in of))


def covar_samp(x: object, y: object) -> Agg:
    def finish(n: Column, sx: Column, sy: Column, sxy: Column) -> Column:
        return F.when(n > 1, (sxy - sx * sy / n) / (n - 1))

    return Agg("covar_samp", (_arg(x), _arg(y)), "algebraic", F.covar_samp, _moments("x", "y", "xy"), finish)


def corr(x: object, y: object) -> Agg:
    def finish(n: Column, sx: Column, sy: Column, sxy: Column, sxx: Column, syy: Column) -> Column:
        spread = F.sqrt(F.greatest(n * sxx - sx * sx, F.lit(0.0))) * F.sqrt(F.greatest(n * syy - sy * sy, F.lit(0.0)))
        return F.when(spread > 0, (n * sxy - sx * sy) / spread)

    # Spark's own corr fails on a group without spread; here it has none.
    states = _moments("x", "y", "xy", "xx", "yy")
    return Agg("corr", (_arg(x), _arg(y)), "algebraic", lambda x, y: finish(*(make(x, y) for make, _ in states)), states, finish)


def max_by(arg: object, by: object) -> Agg:
    def pair(x: Column, o: Column) -> Column:
        return F.max(F.when(o.isNotNull(), F.struct(o.alias("o"), x.alias("x"))))

    return Agg("max_by", (_arg(arg), _arg(by)), "distributive", lambda x, o: pair(x, o)["x"], ((pair, F.max),), lambda s: s["x"])


def min_by(arg: object, by: object) -> Agg:
    def pair(x: Column, o: Column) -> Column:
        return F.min(F.when(o.isNotNull(), F.struct(o.alias("o"), x.alias("x"))))

    return Agg("min_by", (_arg(arg), _arg(by)), "distributive", lambda x, o: pair(x, o)["x"], ((pair, F.min),), lambda s: s["x"])


first_by, last_by = min_by, max_by


def _holistic(fn: str, arg: object, whole, empty=None) -> Agg:
    return Agg(fn, (_arg(arg),), "holistic", whole, empty=empty, empty_initial=empty)


def median(arg: object) -> Agg:
    return _holistic("median", arg, F.median)


def percentile(arg: object, p: float) -> Agg:
    return _holistic("percentile", arg, lambda x: F.percentile(x, F.lit(p)))


def mode_(arg: object) -> Agg:
    """The most frequent value; of several the smallest."""
    return _holistic("mode", arg, lambda x: F.mode(x, True))


def count_distinct(arg: object) -> Agg:
    return _holistic("count_distinct", arg, F.count_distinct, 0)


def collect(arg: object) -> Agg:
    return _holistic("collect", arg, lambda x: F.sort_array(F.collect_list(x)))


def listagg(arg: object, separator: str = ",") -> Agg:
    """The values as one text, in ascending order of the values."""
    return _holistic("listagg", arg, lambda x: F.when(F.count(x) > 0, F.array_join(F.transform(F.sort_array(F.collect_list(x)), lambda v: v.cast("string")), separator)))


def any_value(arg: object) -> Agg:
    """Some value of the match set, NULL only where there is no other."""
    return _distributive("any_value", arg, lambda x: F.any_value(x, True), lambda x: F.any_value(x, True))


def approx_median(arg: object, k: int = 200) -> Agg:
    """The median of a mergeable quantile sketch; larger k, smaller rank error."""

    def make(x: Column) -> Column:
        return F.call_function("kll_sketch_agg_double", x.cast("double"), F.lit(k))

    def merge(s: Column) -> Column:
        return F.call_function("kll_merge_agg_double", s, F.lit(k))

    def read(s: Column) -> Column:
        return F.call_function("kll_sketch_get_quantile_double", s, F.lit(0.5))

    return Agg("approx_median", (_arg(arg),), "sketch", lambda x: read(make(x)), ((make, merge),), read)


def approx_distinct(arg: object, lg: int = 12) -> Agg:
    """Distinct values by a mergeable sketch of 2 ** lg registers."""

    def make(x: Column) -> Column:
        return F.hll_sketch_agg(x, F.lit(lg))

    return Agg("approx_distinct", (_arg(arg),), "sketch", lambda x: F.hll_sketch_estimate(make(x)), ((make, lambda s: F.hll_union_agg(s, F.lit(False))),), F.hll_sketch_estimate, None, 0, 0)


def udaf(arg: object, init: object, update: Callable, finish: Callable, kind: str = "double", merge: Callable | None = None) -> Agg:
    """A user's aggregate by callbacks: start, add a value, report.

    ``update`` may raise StopIteration to report early. Without ``merge`` (of two states) it is opaque and never
    rolled up; with it, coarser levels are made from finer states, which travel pickled.
    """
    import pickle

    import pandas as pd

    def run(values: pd.Series) -> object:
        state = init() if callable(init) else init
        try:
            for v in values.dropna():
                state = update(state, v)
        except StopIteration as e:
            state = e.value
        return state

    def fold(values: pd.Series) -> object:
        return finish(run(values))

    fold.__annotations__ = {"values": pd.Series, "return": float}
    whole = F.pandas_udf(fold, kind)
    if merge is None:
        return Agg("udaf", (_arg(arg),), "opaque", whole, alone=True)

    def start(values: pd.Series) -> object:
        return pickle.dumps(run(values))

    def join(states: pd.Series) -> object:
        held = [pickle.loads(s) for s in states.dropna()]
        if not held:
            return None
        out = held[0]
        for s in held[1:]:
            out = merge(out, s)
        return pickle.dumps(out)

    def report(states: pd.Series) -> pd.Series:
        return states.map(lambda s: None if s is None else finish(pickle.loads(s)))

    start.__annotations__, join.__annotations__ = {"values": pd.Series, "return": bytes}, {"states": pd.Series, "return": bytes}
    report.__annotations__ = {"states": pd.Series, "return": pd.Series}
    return Agg("udaf", (_arg(arg),), "algebraic", whole, ((F.pandas_udf(start, "binary"), F.pandas_udf(join, "binary")),), F.pandas_udf(report, kind), alone=True)
