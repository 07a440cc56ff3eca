"""Expressions over a base and a detail table.

Predicates must be taken apart (which side does a conjunct read, what is an equality?), which Spark's
columns don't allow from Python. So they are built from this small tree and become columns last.
"""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

Resolve = Callable[[str], Column]


class Expr:
    """A node: a column of one side, a literal, an operation, or a call."""

    __hash__ = None  # == builds an expression

    def __init__(self, kind: str, op: object = None, args: tuple[Expr, ...] = ()):
        self.kind, self.op, self.args = kind, op, args

    # ---- building
    def _bin(self, op: str, other: object, swap: bool = False) -> Expr:
        both = (wrap(other), self) if swap else (self, wrap(other))
        return Expr("bin", op, both)

    def __eq__(self, o):  # type: ignore[override]
        return self._bin("=", o)

    def __ne__(self, o):  # type: ignore[override]
        return self._bin("<>", o)

    def __lt__(self, o):
        return self._bin("<", o)

    def __le__(self, o):
        return self._bin("<=", o)

    def __gt__(self, o):
        return self._bin(">", o)

    def __ge__(self, o):
        return self._bin(">=", o)

    def __add__(self, o):
        return self._bin("+", o)

    def __radd__(self, o):
        return self._bin("+", o, True)

    def __sub__(self, o):
        return self._bin("-", o)

    def __rsub__(self, o):
        return self._bin("-", o, True)

    def __mul__(self, o):
        return self._bin("*", o)

    def __rmul__(self, o):
        return self._bin("*", o, True)

    def __truediv__(self, o):
        return self._bin("/", o)

    def __and__(self, o):
        return self._bin("and", o)

    def __or__(self, o):
        return self._bin("or", o)

    def __invert__(self):
        return Expr("not", None, (self,))

    def same(self, o: object) -> Expr:
        """Equality for which NULL equals NULL."""
        return self._bin("<=>", o)

    def isin(self, *values: object) -> Expr:
        return Expr("in", values, (self,))

    def between(self, lo: object, hi: object) -> Expr:
        return (self >= lo) & (self <= hi)

    def is_null(self) -> Expr:
        return Expr("null", None, (self,))

    # ---- reading
    def key(self) -> str:
        return f"({self.kind} {self.op!r} {' '.join(a.key() for a in self.args)})"

    def refs(self) -> set[tuple[str, str]]:
        """(side, column) of all columns read; side is B or R."""
        if self.kind in "BR":
            return {(self.kind, self.op)}
        if self.kind == "raw":
            return {(m[0].upper(), m[1]) for m in _RAW.findall(self.op)}
        return set().union(*(a.refs() for a in self.args)) if self.args else set()

    def sides(self) -> str:
        return "".join(sorted({s for s, _ in self.refs()}))

    def replace(self, change: Callable[[Expr], Expr | None]) -> Expr:
        """The tree with each node for which ``change`` gives another replaced by it."""
        if (new := change(self)) is not None:
            return new
        return Expr(self.kind, self.op, tuple(a.replace(change) for a in self.args))

    def col(self, base: Resolve, detail: Resolve) -> Column:
        a = [x.col(base, detail) for x in self.args]
        match self.kind:
            case "B":
                return base(self.op)
            case "R":
                return detail(self.op)
            case "lit":
                return F.lit(self.op)
            case "not":
                return ~a[0]
            case "null":
                return a[0].isNull()
            case "in":
                return a[0].isin(*self.op)
            case "bin":
                return _OPS[self.op](*a)
            case "call":
                return F.call_function(self.op, *a)
            case "apply":
                return self.op(*a)
            case "raw":
                names: dict[str, Column] = {}
                for side, name in self.refs():
                    names[f"{side.lower()}.{name}"] = base(name) if side == "B" else detail(name)
                # Column names are unique after prefixing, so text can stand for them.
                return F.expr(_RAW.sub(lambda m: f"`{_name(names[m[0]])}`", self.op))
        raise ValueError(self.kind)


def _name(c: Column) -> str:
    return str(c).removeprefix("Column<'").removesuffix("'>")


_RAW = re.compile(r"\b([br])\.(\w+)")
_OPS = {
    "=": lambda x, y: x == y, "<>": lambda x, y: x != y, "<": lambda x, y: x < y, "<=": lambda x, y: x <= y, ">": lambda x, y: x > y, ">=": lambda x, y: x >= y,
    "+": lambda x, y: x + y, "-": lambda x, y: x - y, "*": lambda x, y: x * y, "/": lambda x, y: x / y, "and": lambda x, y: x & y, "or": lambda x, y: x | y,
    "<=>": lambda x, y: x.eqNullSafe(y),
}


def B(name: str) -> Expr:
    """A column of the base, or one made by an earlier phase."""
    return Expr("B", name)


def R(name: str) -> Expr:
    """A column of the detail."""
    return Expr("R", name)


def lit(value: object) -> Expr:
    return Expr("lit", value)


def wrap(value: object) -> Expr:
    return value if isinstance(value, Expr) else lit(value)


class _Functions:
    """``fn.month(R("dt"))``: any SQL function by its name."""

    def __getattr__(self, name: str) -> Callable[..., Expr]:
        return lambda *args: Expr("call", name, tuple(map(wrap, args)))


fn = _Functions()


def apply(function: Callable[..., Column], *args: object) -> Expr:
    """A Python function of columns, such as a UDF: opaque, so never taken apart."""
    return Expr("apply", function, tuple(map(wrap, args)))


def raw(sql: str) -> Expr:
    """SQL text that reads b.column and r.column: opaque, so never taken apart."""
    return Expr("raw", sql)


def dims_match(*dims: str) -> Expr:
    """Null-safe equality on all dimensions; a base of several granularities matches those it keeps."""
    return all_of([R(d).same(B(d)) for d in dims])


def conjuncts(e: Expr) -> list[Expr]:
    if e.kind == "bin" and e.op == "and":
        return [c for a in e.args for c in conjuncts(a)]
    return [] if e.kind == "lit" and e.op is True else [e]


def all_of(parts: list[Expr]) -> Expr:
    out = lit(True)
    for k, p in enumerate(parts):
        out = out & p if k else p
    return out


def any_of(parts: list[Expr]) -> Expr:
    out = lit(False)
    for k, p in enumerate(parts):
        out = out | p if k else p
    return out


def equality(e: Expr) -> tuple[Expr, Expr, bool] | None:
    """(base side, detail side, null-safe) of a conjunct that equates the two sides."""
    if e.kind == "bin" and e.op in ("=", "<=>"):
        x, y = e.args
        if (x.sides(), y.sides()) == ("R", "B"):
            x, y = y, x
        if (x.sides(), y.sides()) == ("B", "R"):
            return _bare_detail(x, y, e.op == "<=>")
    return None


def _bare_detail(b: Expr, r: Expr, safe: bool) -> tuple[Expr, Expr, bool]:
    """Constant offsets move to the base, so that phases with different offsets share a detail key."""
    while r.kind == "bin" and r.op in "+-" and (r.args[1].sides() == "" or (r.op == "+" and r.args[0].sides() == "")):
        rest, offset = (r.args[0], r.args[1]) if r.args[1].sides() == "" else (r.args[1], r.args[0])
        b, r = Expr("bin", "-" if r.op == "+" else "+", (b, offset)), rest
    return b, r, safe


def date_range(e: Expr, year: str, day: str) -> Expr | None:
    """For a comparison of a year column with a constant the same as a range of its date column."""
    if e.kind != "bin" or e.op not in ("=", "<", "<=", ">", ">="):
        return None
    x, y = e.args
    op = e.op
    if x.kind == "lit" and y.kind == "R":
        x, y, op = y, x, {"<": ">", "<=": ">=", ">": "<", ">=": "<="}.get(op, op)
    if x.kind != "R" or x.op != year or y.kind != "lit" or not isinstance(y.op, int):
        return None
    # As text, Spark turns them into the column's own kind, which scans understand.
    first, after = lit(f"{y.op:04}-01-01"), lit(f"{y.op + 1:04}-01-01")
    d = R(day)
    return {"=": (d >= first) & (d < after), "<": d < first, "<=": d < after, ">": d >= after, ">=": d >= first}[op]
