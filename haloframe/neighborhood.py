"""Functions of a cell and its neighbours, recorded as expressions.

A user function gets a :class:`Neighborhood`; calling it with relative offsets reads a neighbour. Run once on a
recorder, the function leaves an expression tree, from which the neighbours it reads, the halo, a Spark column, a
NumPy evaluation and a SQL text all follow.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field
from itertools import product
from numbers import Number

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

Offset = tuple[int, ...]


class NotTraceable(Exception):
    """The function branches on a neighbour's value, so that one run does not show all it may read."""


class HaloOverrun(Exception):
    """A neighbour was asked for that the halo in force does not hold."""


class Node:
    def __add__(self, o):
        return Op("+", (self, _node(o)))

    def __radd__(self, o):
        return Op("+", (_node(o), self))

    def __sub__(self, o):
        return Op("-", (self, _node(o)))

    def __rsub__(self, o):
        return Op("-", (_node(o), self))

    def __mul__(self, o):
        return Op("*", (self, _node(o)))

    def __rmul__(self, o):
        return Op("*", (_node(o), self))

    def __truediv__(self, o):
        return Op("/", (self, _node(o)))

    def __rtruediv__(self, o):
        return Op("/", (_node(o), self))

    def __neg__(self):
        return Op("neg", (self,))

    def __abs__(self):
        return Op("abs", (self,))

    def __lt__(self, o):
        return Op("<", (self, _node(o)))

    def __le__(self, o):
        return Op("<=", (self, _node(o)))

    def __gt__(self, o):
        return Op(">", (self, _node(o)))

    def __ge__(self, o):
        return Op(">=", (self, _node(o)))

    def __bool__(self):
        raise NotTraceable("a branch on a cell's value; use where(condition, a, b)")

    def __float__(self):
        raise NotTraceable("a cell's value is not known while tracing")


@dataclass(frozen=True, eq=False)
class Cell(Node):
    offset: Offset
    attr: str


@dataclass(frozen=True, eq=False)
class Const(Node):
    value: float


@dataclass(frozen=True, eq=False)
class Op(Node):
    name: str
    args: tuple[Node, ...]


@dataclass(frozen=True, eq=False)
class Aggregate(Node):
    """One aggregate over several cells; absent ones are left out if ``shrink``, else they make the result null."""

    kind: str
    args: tuple[Node, ...]


def _node(x) -> Node:
    if isinstance(x, Node):
        return x
    if isinstance(x, (Number, np.number)):
        return Const(float(x))
    raise TypeError(f"{type(x).__name__} has no place in a neighbourhood function")


def _call(name: str, scalar: Callable):
    def f(*xs):
        return Op(name, tuple(map(_node, xs))) if any(isinstance(x, Node) for x in xs) else scalar(*xs)

    f.__name__ = name
    return f


sqrt = _call("sqrt", math.sqrt)
exp = _call("exp", math.exp)
least = _call("least", min)
greatest = _call("greatest", max)
where = _call("where", lambda c, a, b: a if c else b)


def box(*ranges: Iterable[int]) -> list[Offset]:
    """All offsets of a rectangular neighbourhood, the last axis fastest."""
    return list(product(*ranges))


class Neighborhood:
    """Handed to a user function: ``s(0, -1)`` reads a neighbour, ``s(0, 1, attr="u")`` one of another attribute."""

    def __init__(self, rank: int, attrs: tuple[str, ...]):
        self.rank, self.attrs = rank, attrs

    def read(self, offset: Offset, attr: str):
        return Cell(offset, attr)

    def __call__(self, *offset: int, attr: str | None = None):
        if len(offset) != self.rank:
            raise ValueError(f"{len(offset)} offsets given to an array of rank {self.rank}")
        attr = attr or self.attrs[0]
        if attr not in self.attrs:
            raise KeyError(attr)
        return self.read(tuple(map(int, offset)), attr)

    @property
    def centre(self) -> Offset:
        return (0,) * self.rank

    def _aggregate(self, kind: str, offsets, attr):
        return Aggregate(kind, tuple(self(*o, attr=attr) for o in offsets))

    def mean(self, offsets, attr=None):
        return self._aggregate("mean", offsets, attr)

    def sum(self, offsets, attr=None):
        return self._aggregate("sum", offsets, attr)

    def min(self, offsets, attr=None):
        return self._aggregate("min", offsets, attr)

    def max(self, offsets, attr=None):
        return self._aggregate("max", offsets, attr)


class Probe(Neighborhood):
    """A neighbourhood of known values; it notes which offsets are read."""

    def __init__(self, rank, attrs, values: Callable[[Offset, str], float]):
        super().__init__(rank, attrs)
        self.values, self.seen = values, {}

    def read(self, offset, attr):
        self.seen[offset, attr] = None
        return self.values(offset, attr)

    def _aggregate(self, kind, offsets, attr):
        xs = [self(*o, attr=attr) for o in offsets]
        return {"mean": lambda: sum(xs) / len(xs), "sum": lambda: sum(xs), "min": lambda: min(xs), "max": lambda: max(xs)}[kind]()


@dataclass(frozen=True)
class Halo:
    """Cells to be read beyond a chunk, below and above, on each axis."""

    lo: tuple[int, ...]
    hi: tuple[int, ...]

    @staticmethod
    def of(offsets: Iterable[Offset], rank: int, symmetric: bool = False) -> "Halo":
        offsets = list(offsets) or [(0,) * rank]
        lo = tuple(max(0, *(-o[a] for o in offsets)) for a in range(rank))
        hi = tuple(max(0, *(o[a] for o in offsets)) for a in range(rank))
        if symmetric:
            lo = hi = tuple(map(max, lo, hi))
        return Halo(lo, hi)

    @staticmethod
    def width(w, rank: int) -> "Halo":
        w = tuple(w) if isinstance(w, (tuple, list)) else (w,) * rank
        return Halo(w, w)

    def covers(self, o: "Halo") -> bool:
        return all(a >= b for a, b in zip(self.lo + self.hi, o.lo + o.hi))

    def plus(self, o: "Halo") -> "Halo":
        return Halo(tuple(map(sum, zip(self.lo, o.lo))), tuple(map(sum, zip(self.hi, o.hi))))


@dataclass(frozen=True)
class Access:
    """What a function reads: cells in order of first use, its outputs if it could be traced, and its halo."""

    cells: tuple[tuple[Offset, str], ...]
    outputs: dict[str, Node] | None
    rank: int
    halo: Halo = field(default=None)

    @property
    def offsets(self) -> list[Offset]:
        return list(dict.fromkeys(o for o, _ in self.cells))

    @property
    def pointwise(self) -> bool:
        return all(not any(o) for o in self.offsets)


def cells_of(node: Node, into: dict | None = None) -> dict:
    into = {} if into is None else into
    if isinstance(node, Cell):
        into[node.offset, node.attr] = None
    elif not isinstance(node, Const):
        for a in node.args:
            cells_of(a, into)
    return into


def simplify(node: Node) -> Node:
    """Drop products with a constant zero and sums with zero, so that such neighbours need no halo."""
    if isinstance(node, (Cell, Const)):
        return node
    args = tuple(map(simplify, node.args))
    if isinstance(node, Op):
        zero = [isinstance(a, Const) and a.value == 0 for a in args]
        if node.name == "*" and any(zero):
            return Const(0.0)
        if node.name == "+" and any(zero):
            return args[1] if zero[0] else args[0]
        if node.name == "-" and zero[1]:
            return args[0]
        if node.name in ("+", "-", "*", "/") and all(isinstance(a, Const) for a in args):
            x, y = args[0].value, args[1].value
            if node.name != "/" or y:
                return Const({"+": x + y, "-": x - y, "*": x * y, "/": x / y if y else 0.0}[node.name])
        return Op(node.name, args)
    return Aggregate(node.kind, args)


def discover(fn: Callable, rank: int, attrs: tuple[str, ...], out: str = "value", symmetric: bool = False, default: Halo | None = None) -> Access:
    """Run ``fn`` once on a recorder. A function that cannot be traced gets ``default`` as its halo, or fails."""
    try:
        result = fn(Neighborhood(rank, attrs))
        outputs = {k: simplify(_node(v)) for k, v in result.items()} if isinstance(result, dict) else {out: simplify(_node(result))}
    except (NotTraceable, TypeError):
        if default is None:
            raise
        return Access((), None, rank, default)
    seen: dict = {}
    for node in outputs.values():
        cells_of(node, seen)
    return Access(tuple(seen), outputs, rank, Halo.of((o for o, _ in seen), rank, symmetric))


def discover_by_probing(fn: Callable, rank: int, attrs: tuple[str, ...], points: list[Callable[[Offset, str], float]]) -> Access:
    """For opaque functions: run on concrete cells and join what they read; later reads beyond it fail loudly."""
    seen: dict = {}
    for values in points:
        probe = Probe(rank, attrs, values)
        fn(probe)
        seen |= probe.seen
    return Access(tuple(seen), None, rank, Halo.of((o for o, _ in seen), rank))


_COLUMN = {
    "+": lambda a, b: a + b,
    "-": lambda a, b: a - b,
    "*": lambda a, b: a * b,
    "/": lambda a, b: F.try_divide(a, b),
    "neg": lambda a: -a,
    "abs": F.abs,
    "sqrt": F.sqrt,
    "exp": F.exp,
    "least": lambda *a: F.when(_none(a), F.least(*a)),
    "greatest": lambda *a: F.when(_none(a), F.greatest(*a)),
    "where": lambda c, a, b: F.when(c, a).otherwise(b),
    "<": lambda a, b: a < b,
    "<=": lambda a, b: a <= b,
    ">": lambda a, b: a > b,
    ">=": lambda a, b: a >= b,
}


def _none(columns) -> Column:
    out = F.lit(True)
    for c in columns:
        out = out & c.isNotNull()
    return out


def to_column(node: Node, cell: Callable[[Offset, str], Column], shrink: bool = False) -> Column:
    if isinstance(node, Cell):
        return cell(node.offset, node.attr)
    if isinstance(node, Const):
        return F.lit(node.value)
    args = [to_column(a, cell, shrink) for a in node.args]
    if isinstance(node, Op):
        return _COLUMN[node.name](*args)
    if node.kind in ("min", "max"):
        value = (F.least if node.kind == "min" else F.greatest)(*args) if len(args) > 1 else args[0]
        return value if shrink else F.when(_none(args), value)
    terms = [F.coalesce(a, F.lit(0.0)) for a in args] if shrink else args
    total = terms[0]
    for t in terms[1:]:
        total = total + t
    count = F.lit(float(len(args)))
    if shrink:
        count = F.lit(0.0)
        for a in args:
            count = count + a.isNotNull().cast("double")
        total = F.when(count > 0, total)
    return total if node.kind == "sum" else total / F.when(count > 0, count) if shrink else total / count


def to_sql(node: Node, cell: Callable[[Offset, str], str], shrink: bool = False) -> str:
    """The same expression as SQL text, operation for operation."""
    if isinstance(node, Cell):
        return cell(node.offset, node.attr)
    if isinstance(node, Const):
        return f"CAST({node.value!r} AS DOUBLE)"
    args = [to_sql(a, cell, shrink) for a in node.args]
    if isinstance(node, Op):
        match node.name:
            case "/":
                return f"({args[0]} / nullif({args[1]}, 0))"
            case "neg":
                return f"(-{args[0]})"
            case "where":
                return f"(CASE WHEN {args[0]} THEN {args[1]} ELSE {args[2]} END)"
            case "least" | "greatest":
                return f"(CASE WHEN {' AND '.join(f'{a} IS NOT NULL' for a in args)} THEN {node.name}({', '.join(args)}) END)"
            case "abs" | "sqrt" | "exp":
                return f"{node.name}({args[0]})"
        return f"({args[0]} {node.name} {args[1]})"
    present = " AND ".join(f"{a} IS NOT NULL" for a in args)
    if node.kind in ("min", "max"):
        value = f"{'least' if node.kind == 'min' else 'greatest'}({', '.join(args)})"
        return value if shrink else f"(CASE WHEN {present} THEN {value} END)"
    total = " + ".join(f"coalesce({a}, 0.0::DOUBLE)" if shrink else a for a in args)
    count = " + ".join(f"(CASE WHEN {a} IS NULL THEN 0 ELSE 1 END)" for a in args) if shrink else str(len(args))
    if node.kind == "sum":
        return f"(CASE WHEN ({count}) > 0 THEN ({total}) END)" if shrink else f"({total})"
    return f"(({total}) / nullif(({count})::DOUBLE, 0))"


Masked = tuple[np.ndarray, np.ndarray]


def to_numpy(node: Node, cell: Callable[[Offset, str], Masked], shrink: bool = False) -> Masked:
    """(values, valid) of the expression over whole blocks; NULL is an invalid entry, NaN stays a value."""
    if isinstance(node, Cell):
        return cell(node.offset, node.attr)
    if isinstance(node, Const):
        return np.float64(node.value), np.True_
    args = [to_numpy(a, cell, shrink) for a in node.args]
    values, valid = [a[0] for a in args], [a[1] for a in args]
    with np.errstate(all="ignore"):
        if isinstance(node, Op):
            if node.name == "where":
                pick = valid[0] & values[0]
                return np.where(pick, values[1], values[2]), np.where(pick, valid[1], valid[2])
            ok = valid[0]
            for v in valid[1:]:
                ok = ok & v
            if node.name == "/":
                return np.divide(values[0], np.where(values[1] == 0, 1.0, values[1])), ok & (values[1] != 0)
            f = {"+": np.add, "-": np.subtract, "*": np.multiply, "neg": np.negative, "abs": np.abs, "sqrt": np.sqrt, "exp": np.exp, "<": np.less, "<=": np.less_equal, ">": np.greater, ">=": np.greater_equal}
            if node.name in f:
                return f[node.name](*values), ok
            out = values[0]
            for v in values[1:]:
                out = (np.minimum if node.name == "least" else np.maximum)(out, v)
            return out, ok
        count = sum(v.astype(float) if hasattr(v, "astype") else float(v) for v in valid)
        ok = count > 0 if shrink else count == len(args)
        if node.kind in ("sum", "mean"):
            total = None
            for x, v in zip(values, valid):
                term = np.where(v, x, 0.0) if shrink else x
                total = term if total is None else total + term
            return (total, ok) if node.kind == "sum" else (total / np.where(ok, count, 1.0), ok)
        out, fill = None, np.inf if node.kind == "min" else -np.inf
        for x, v in zip(values, valid):
            term = np.where(v, x, fill)
            out = term if out is None else (np.minimum if node.kind == "min" else np.maximum)(out, term)
        return out, ok


def shift_nodes(node: Node, by: Offset, attr_nodes: dict[str, Node]) -> Node:
    """Replace reads of an intermediate result by its own expression, moved to the neighbour that is read."""
    if isinstance(node, Cell):
        offset = tuple(a + b for a, b in zip(node.offset, by))
        return shift_nodes_inner(attr_nodes[node.attr], offset) if node.attr in attr_nodes else Cell(offset, node.attr)
    if isinstance(node, Const):
        return node
    args = tuple(shift_nodes(a, by, attr_nodes) for a in node.args)
    return Op(node.name, args) if isinstance(node, Op) else Aggregate(node.kind, args)


def shift_nodes_inner(node: Node, by: Offset) -> Node:
    return shift_nodes(node, by, {})
