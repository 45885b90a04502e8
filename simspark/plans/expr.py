"""Immutable expression tree of the algebra and the relational layer, with label inference."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, fields, replace

from simspark.functions.bags import AVG, PERCENT, BagFn, ScoreMap
from simspark.model import Tau
from simspark.operators.algebra import combine_taus


@dataclass(frozen=True)
class ObjPred:
    """A condition on the found object (``o``) or the query object (``q``): column op value."""

    side: str
    column: str
    op: str
    value: object


@dataclass(frozen=True)
class TauPred:
    """``is``, ``contains`` (a label), ``subset`` (of a set) or ``size``."""

    kind: str
    value: object

    def holds(self, t: Tau) -> bool:
        v = self.value
        return {"is": lambda: t == v, "contains": lambda: v in t, "subset": lambda: set(t) <= set(v), "size": lambda: len(t) == v}[self.kind]()  # type: ignore[arg-type]


@dataclass(frozen=True)
class BagPred:
    """g(bag) op value; with ``inner`` the bag is mapped first."""

    g: BagFn
    op: str
    value: float
    inner: tuple[BagFn, ...] = ()


Pred = ObjPred | TauPred | BagPred


class Expr:
    @property
    def children(self) -> tuple[Expr, ...]:
        return tuple(v for f in fields(self) if isinstance(v := getattr(self, f.name), Expr))

    def with_children(self, *new: Expr) -> Expr:
        it = iter(new)
        return replace(self, **{f.name: next(it) for f in fields(self) if isinstance(getattr(self, f.name), Expr)})

    def walk(self) -> Iterator[Expr]:
        yield self
        for c in self.children:
            yield from c.walk()


@dataclass(frozen=True)
class Rank(Expr):
    """First n objects of an engine (None: all), optionally over the part of its database that a predicate keeps."""

    engine: str
    n: int | None
    tau: Tau
    f: ScoreMap = PERCENT
    where: tuple[ObjPred, ...] = ()


@dataclass(frozen=True)
class Lit(Expr):
    """A stored measure by name, with the label sets that it holds."""

    name: str
    taus: frozenset[Tau]


@dataclass(frozen=True)
class Empty(Expr):
    pass


@dataclass(frozen=True)
class Join(Expr):
    op: str
    left: Expr
    right: Expr


@dataclass(frozen=True)
class Merge(Expr):
    left: Expr
    right: Expr


@dataclass(frozen=True)
class Subtract(Expr):
    left: Expr
    right: Expr


@dataclass(frozen=True)
class Select(Expr):
    pred: Pred
    child: Expr


@dataclass(frozen=True)
class Map(Expr):
    f: BagFn
    child: Expr


@dataclass(frozen=True)
class Best(Expr):
    """The n best tuples of label set tau by g(bag)."""

    n: int
    tau: Tau
    g: BagFn
    child: Expr


@dataclass(frozen=True)
class Relation(Expr):
    """(q_id, o_id, score) of one label set."""

    f: BagFn
    tau: Tau
    child: Expr


@dataclass(frozen=True)
class TopN(Expr):
    n: int
    child: Expr


@dataclass(frozen=True)
class RSelect(Expr):
    """score op value over a relation."""

    op: str
    value: float
    child: Expr


@dataclass(frozen=True)
class RProject(Expr):
    columns: tuple[str, ...]
    child: Expr


@dataclass(frozen=True)
class RUnion(Expr):
    left: Expr
    right: Expr


@dataclass(frozen=True)
class RDiff(Expr):
    left: Expr
    right: Expr


@dataclass(frozen=True)
class RIntersect(Expr):
    left: Expr
    right: Expr


@dataclass(frozen=True)
class RWhere(Expr):
    """A condition on the query object or the found object of a relation."""

    pred: ObjPred
    child: Expr


@dataclass(frozen=True)
class RJoin(Expr):
    """The natural join of two relations by their pairs; the score is g of both."""

    g: BagFn
    left: Expr
    right: Expr


@dataclass(frozen=True)
class RProduct(Expr):
    """Pairs of rows for one query object: (q_id, o_id, score, o_id_2, score_2)."""

    left: Expr
    right: Expr


@dataclass(frozen=True)
class RRename(Expr):
    """Columns of a relation under new names, in order."""

    columns: tuple[str, ...]
    child: Expr


# Physical nodes that rules put in.

@dataclass(frozen=True)
class FilterJoin(Expr):
    """An early-stopping union join of two ranks: top-n (n set) or a value bound (lb set)."""

    left: Expr
    right: Expr
    g: BagFn
    n: int | None = None
    lb: float | None = None
    method: str = "invert"


@dataclass(frozen=True)
class FilterRank(Expr):
    child: Expr
    g: BagFn
    lb: float


@dataclass(frozen=True)
class SharedScan(Expr):
    """Two engines over one database, scored in one pass: a union join without a join."""

    left: Expr
    right: Expr


@dataclass(frozen=True)
class Completed(Expr):
    """Winners get their full bags back from ``source``."""

    winners: Expr
    source: Expr


@dataclass(frozen=True)
class Digested(Expr):
    """A measure whose bags are kept as (n, sum, min, max) on the way to a relation."""

    child: Expr


@dataclass(frozen=True)
class View(Expr):
    """A stored sub-query; ``residual`` is what is still to be checked on its rows."""

    name: str
    child: Expr


def possible_taus(e: Expr) -> frozenset[Tau] | None:
    """Label sets that rows of a measure expression may have."""
    match e:
        case Rank():
            return frozenset({e.tau})
        case Lit():
            return e.taus
        case Empty():
            return frozenset()
        case Join() | SharedScan() | FilterJoin():
            op = e.op if isinstance(e, Join) else "union"
            a, b = possible_taus(e.left), possible_taus(e.right)
            return None if a is None or b is None else frozenset(combine_taus(op, x, y) for x in a for y in b)
        case Merge():
            a, b = possible_taus(e.left), possible_taus(e.right)
            return None if a is None or b is None else a | b
        case Subtract():
            return possible_taus(e.left)
        case Select(pred=TauPred() as p):
            t = possible_taus(e.child)
            return None if t is None else frozenset(x for x in t if p.holds(x))
        case Best():
            t = possible_taus(e.child)
            return frozenset({e.tau}) if t is None else t & {e.tau}
        case Completed():
            return possible_taus(e.winners)
        case Select() | Map() | FilterRank() | View() | Digested():
            return possible_taus(e.child)
    return None


def singleton_bags(e: Expr) -> bool:
    """Whether every bag is known to have one member."""
    match e:
        case Rank() | Map():
            return True
        case Select() | Best() | FilterRank() | View():
            return singleton_bags(e.child)
        case Subtract():
            return singleton_bags(e.left)
    return False


def canonical(e: Expr) -> Expr:
    """Commutative operands in a fixed order, selections sorted: equal forms for equal meanings, as far as syntax goes."""
    e = e.with_children(*map(canonical, e.children)) if e.children else e
    if isinstance(e, Merge) or (isinstance(e, Join) and e.op in ("union", "intersection")):
        a, b = sorted((e.left, e.right), key=repr)
        e = replace(e, left=a, right=b)
        if isinstance(e, Merge):  # associative: a right-leaning chain of sorted parts
            parts = sorted(_merged(e), key=repr)
            out = parts[-1]
            for p in reversed(parts[:-1]):
                out = Merge(p, out)
            e = out
    if isinstance(e, Select):
        preds, child = [], e
        while isinstance(child, Select):
            preds.append(child.pred)
            child = child.child
        for p in sorted(preds, key=repr, reverse=True):
            child = Select(p, child)
        e = child
    return e


def _merged(e: Expr) -> list[Expr]:
    return _merged(e.left) + _merged(e.right) if isinstance(e, Merge) else [e]


def equivalent(a: Expr, b: Expr) -> bool:
    return canonical(a) == canonical(b)


def q1(e: str = "E", i: str = "I", n: int = 5, bound: int | None = 60, g: BagFn = AVG) -> Expr:
    """Best n by g over all of one engine joined with the first ``bound`` of another."""
    joined = Join("union", Rank(e, None, (e,)), Rank(i, bound, (i,)))
    t = tuple(sorted({e, i}))
    return RProject(("o_id", "score"), Relation(g, t, Best(n, t, g, joined)))
