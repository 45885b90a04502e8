"""Expected rows per label set, time and found objects of an expression, and costs of running a selection."""

from __future__ import annotations

import math
from collections.abc import Mapping
from dataclasses import dataclass, field

from simspark.model import Tau
from simspark.operators.algebra import combine_taus
from simspark.plans import expr as X


@dataclass(frozen=True)
class CostEstimate:
    card: Mapping[Tau, float]
    time: float
    objects: float

    @property
    def total_card(self) -> float:
        return sum(self.card.values())


@dataclass
class Stats:
    """Sizes of engines' databases, costs of their calls, selectivities, stored measures' own estimates."""

    sizes: dict[str, int] = field(default_factory=dict)
    fixed: dict[str, float] = field(default_factory=dict)
    per_row: dict[str, float] = field(default_factory=dict)
    literals: dict[str, CostEstimate] = field(default_factory=dict)
    selectivity: dict[str, float] = field(default_factory=dict)
    overlap: float = 1.0
    row_time: float = 0.001
    stored: frozenset[str] = frozenset()  # engines whose rankings are stored in pages

    def of(self, p: X.Pred) -> float:
        return self.selectivity.get(repr(p), {X.TauPred: 0.5, X.ObjPred: 0.1, X.BagPred: 0.3}[type(p)])


def rank_time(s: Stats, engine: str, n: float) -> float:
    return s.fixed.get(engine, 10.0) + s.per_row.get(engine, 0.01) * n


def estimate(e: X.Expr, s: Stats, paid: set | None = None) -> CostEstimate:
    """``paid`` holds views met before, whose time is not charged again."""
    paid = set() if paid is None else paid
    kids = [estimate(c, s, paid) for c in e.children]
    time = sum(k.time for k in kids)
    charge = lambda card: time + s.row_time * sum(card.values())
    match e:
        case X.Rank():
            size = s.sizes.get(e.engine, 1000) * (1.0 if not e.where else max(1e-9, math.prod(s.of(p) for p in e.where)))
            n = min(e.n, size) if e.n is not None else size
            return CostEstimate({e.tau: n}, rank_time(s, e.engine, n), n)
        case X.Lit():
            return s.literals.get(e.name, CostEstimate({t: 100.0 for t in e.taus}, 1.0, 100.0))
        case X.Empty():
            return CostEstimate({}, 0.0, 0.0)
        case X.Join() | X.SharedScan():
            a, b = kids
            objects = min(a.objects, b.objects) * s.overlap
            card: dict = {}
            for t1, v1 in a.card.items():
                for t2, v2 in b.card.items():
                    t = combine_taus(getattr(e, "op", "union"), t1, t2)
                    card[t] = card.get(t, 0.0) + objects * min(v1 / max(a.objects, 1e-9), v2 / max(b.objects, 1e-9))
            if isinstance(e, X.SharedScan):
                time = max(k.time for k in kids)
            return CostEstimate(card, charge(card), objects)
        case X.FilterJoin():
            a, b = kids
            n = min(a.objects, b.objects)
            out = min(e.n, n) if e.n is not None else n * 0.3
            depth = min(1.0, (out / max(n, 1.0)) ** 0.5)  # independent ranks: a pair of the top part is met at the root depth
            t = next(iter(X.possible_taus(e) or {()}))
            lists = [x.n is not None for x in (e.left, e.right)]
            if all(isinstance(x, X.Rank) and x.n is None and x.engine in s.stored for x in (e.left, e.right)):
                return CostEstimate({t: out}, time * max(depth, 0.05), out)
            if lists[0] != lists[1]:  # the list in full, then the other engine on its objects
                few, other = (a, e.right.engine) if lists[0] else (b, e.left.engine)
                return CostEstimate({t: out}, few.time + rank_time(s, other, few.objects) + s.row_time * out, out)
            return CostEstimate({t: out}, time + s.row_time * (a.objects + b.objects), out)  # both in full, kept and read again
        case X.Merge():
            a, b = kids
            card = {t: a.card.get(t, 0.0) + b.card.get(t, 0.0) for t in {*a.card, *b.card}}
            return CostEstimate(card, charge(card), max(a.objects, b.objects))
        case X.Subtract():
            a, b = kids
            left = max(0.0, 1 - min(a.objects, b.objects) / max(a.objects, 1e-9))
            card = {t: v * left for t, v in a.card.items()}
            return CostEstimate(card, charge(card), a.objects * left)
        case X.Select():
            k = kids[0]
            if isinstance(e.pred, X.TauPred):
                card = {t: v for t, v in k.card.items() if e.pred.holds(t)}
                return CostEstimate(card, charge(card), k.objects if card else 0.0)
            q = s.of(e.pred)
            card = {t: v * q for t, v in k.card.items()}
            return CostEstimate(card, charge(card), k.objects * q)
        case X.FilterRank():
            card = {t: v * 0.3 for t, v in kids[0].card.items()}
            pages = isinstance(e.child, X.Rank) and e.child.n is None and e.child.engine in s.stored
            return CostEstimate(card, time * (0.4 if pages else 1.0), kids[0].objects * 0.3)
        case X.Best():
            k = kids[0]
            card = {e.tau: min(float(e.n), k.card.get(e.tau, 0.0))}
            return CostEstimate(card, charge(card), min(float(e.n), k.objects))
        case X.Relation():
            k = kids[0]
            card = {e.tau: k.card.get(e.tau, 0.0)}
            return CostEstimate(card, charge(card), min(k.objects, card[e.tau]))
        case X.TopN():
            k = kids[0]
            card = {t: min(float(e.n), v) for t, v in k.card.items()}
            return CostEstimate(card, charge(card), min(float(e.n), k.objects))
        case X.View():
            if e.name in paid:
                return CostEstimate(kids[0].card, 0.0, kids[0].objects)
            paid.add(e.name)
            return kids[0]
        case X.RUnion():
            a, b = kids
            card = {t: a.card.get(t, 0.0) + b.card.get(t, 0.0) for t in {*a.card, *b.card}}
            return CostEstimate(card, charge(card), max(a.objects, b.objects))
    return CostEstimate(kids[0].card, time, kids[0].objects)  # map, project and the rest keep what they get


def selection_costs(p: X.ObjPred, r: X.Rank, s: Stats, accepts: bool = True, stops_early: bool = False) -> dict[str, float]:
    """Costs of the legal ways to select over an engine call."""
    size, q = s.sizes.get(r.engine, 1000), s.of(p)
    n = lambda m: min(r.n, m) if r.n is not None else m
    scan = s.row_time * size
    convert = s.row_time * 5 * size * q
    out = {"P3": rank_time(s, r.engine, n(size)) + s.row_time * n(size)}
    if r.n is None:
        out["P1"] = scan + convert + rank_time(s, r.engine, size * q)
        if accepts:
            out["P2"] = rank_time(s, r.engine, size * q)
    if stops_early:
        out["P4"] = out["P3"] * 0.5
    return out


def choose_selection_strategy(p: X.ObjPred, r: X.Rank, s: Stats, **legal) -> str:
    costs = selection_costs(p, r, s, **legal)
    return min(costs, key=lambda k: (costs[k], k))
