"""Scan-and-probe on column batches: each task tests its batches of the detail against every base row at once per
row, and keeps accumulators; one row of states per task and base row is merged at the end.

For small bases and simple predicates, and for comparison: its work is detail rows times base rows. The base is
sent to the tasks, so its size is checked, and a larger one is an error.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from ..functions.aggs import Agg
from ..functions.expr import Expr
from .attach import Options, Phase, Split, _finish, _join_back, _small
from .base import Base, Detail

_CALLS = {
    "=": pc.equal, "<>": pc.not_equal, "<": pc.less, "<=": pc.less_equal, ">": pc.greater, ">=": pc.greater_equal,
    "+": pc.add, "-": pc.subtract, "*": pc.multiply, "and": pc.and_kleene, "or": pc.or_kleene,
}
#: The accumulators of each aggregate: (of a batch's values, of two states).
_STATES = {
    "count": ((lambda v: len(v) - v.null_count, lambda a, b: a + b),),
    "sum": ((lambda v: pc.sum(v).as_py(), lambda a, b: b if a is None else a if b is None else a + b),),
    "min": ((lambda v: pc.min(v).as_py(), lambda a, b: b if a is None else a if b is None else min(a, b)),),
    "max": ((lambda v: pc.max(v).as_py(), lambda a, b: b if a is None else a if b is None else max(a, b)),),
}
_STATES["avg"] = _STATES["sum"] + _STATES["count"]


def _value(e: Expr, row: dict, batch: dict, n: int):
    match e.kind:
        case "B":
            return pa.scalar(row[e.op])
        case "R":
            return batch[e.op]
        case "lit":
            return pa.scalar(e.op)
        case "not":
            return pc.invert(_value(e.args[0], row, batch, n))
        case "null":
            return pc.is_null(_value(e.args[0], row, batch, n))
        case "in":
            return pc.is_in(_value(e.args[0], row, batch, n), value_set=pa.array(list(e.op)))
        case "bin" if e.op == "<=>":
            x, y = (_value(a, row, batch, n) for a in e.args)
            same = pc.fill_null(pc.equal(x, y), False)
            return pc.or_(same, pc.and_(pc.is_null(x), pc.is_null(y)))
        case "bin" if e.op in _CALLS:
            return _CALLS[e.op](*(_value(a, row, batch, n) for a in e.args))
    raise ValueError(f"no batch form of {e.kind} {e.op!r}")


def _full(v, n: int) -> pa.Array:
    return v if isinstance(v, (pa.Array, pa.ChunkedArray)) else pa.array([v.as_py()] * n, v.type)


def vector_probe(base: Base, detail: Detail | DataFrame, aggs: Sequence[Agg], on: Expr, options: Options | None = None) -> DataFrame:
    """Every base row with count, sum, min, max or avg of its matching detail rows."""
    options, d = options or Options(), detail if isinstance(detail, Detail) else Detail(detail)
    phase = Phase(d, tuple(aggs), on)
    if bad := [a.fn for a in aggs if a.fn not in _STATES]:
        raise ValueError(f"no batch accumulators for {', '.join(bad)}")
    reads = sorted({n for s, n in set().union(on.refs(), *(a.refs() for a in aggs)) if s == "B"}) or list(base.df.columns[:1])
    rows = base.df.select(*(F.col(f"`{c}`") for c in reads)).distinct()
    if not _small(rows, options):
        raise ValueError("the base is too large to send to every task")
    held = [r.asDict() for r in rows.collect()]  # bounded by the check above
    needed = sorted({n for s, n in set().union(on.refs(), *(a.refs() for a in aggs)) if s == "R"}) or d.df.columns[:1]
    names = phase.names()
    made = [(n, i, step) for a, n in zip(aggs, names, strict=True) for i, step in enumerate(_STATES[a.fn])]
    probe = d.df.groupBy().agg(*(make(*a.of(_own, _own, None)).alias(f"__s_{n}_{i}") for a, n in zip(aggs, names, strict=True) for i, (make, _) in enumerate(a.states)))
    schema = "__row int, " + ", ".join(f"`{c}` {k}" for c, k in probe.dtypes)

    types = [f.type for f in to_arrow_schema(probe.schema)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        states: dict[int, list] = {}
        for b in batches:
            columns = {c: b.column(i) for i, c in enumerate(b.schema.names)}
            for k, row in enumerate(held):
                mask = pc.fill_null(_full(_value(on, row, columns, b.num_rows), b.num_rows).cast(pa.bool_()), False)
                if not pc.any(mask).as_py():
                    continue
                found = []
                for a in aggs:
                    v = pc.filter(_full(_value(a.args[0], row, columns, b.num_rows), b.num_rows) if a.args else mask, mask)
                    found += [take(v) for take, _ in _STATES[a.fn]]
                old = states.get(k)
                states[k] = found if old is None else [step[1](x, y) for (_, _, step), x, y in zip(made, old, found, strict=True)]
        if states:
            yield pa.RecordBatch.from_arrays(
                [pa.array(list(states), pa.int32()), *(pa.array([s[i] for s in states.values()], types[i]) for i in range(len(made)))], ["__row", *(f"__s_{n}_{i}" for n, i, _ in made)]
            )

    parts = d.df.select(*(F.col(f"`{c}`") for c in needed)).mapInArrow(run, schema)
    merged = parts.groupBy("__row").agg(*(merge(F.col(f"`__s_{n}_{i}`")).alias(f"__s_{n}_{i}") for a, n in zip(aggs, names, strict=True) for i, (_, merge) in enumerate(a.states)))
    done = merged.select("__row", *(a.finish(*(F.col(f"`__s_{n}_{i}`") for i in range(len(a.states)))).alias(n) for a, n in zip(aggs, names, strict=True)))
    keyed = d.df.sparkSession.createDataFrame([(i, *(r[c] for c in reads)) for i, r in enumerate(held)], f"__row int, {', '.join(f'`{c}` {k}' for c, k in rows.dtypes)}")
    out = _join_back(base.df, keyed.join(F.broadcast(done), "__row", "left").drop("__row"), reads)
    return _finish(out, [phase], [Split()], options)


def _own(name: str):
    return F.col(f"`{name}`")
