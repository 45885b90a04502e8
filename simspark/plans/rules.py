"""Rewrite rules: each names its kind (equal, contains, approximate) and refuses where its guard fails."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from simspark.operators.algebra import combine_taus
from simspark.operators.filters import Filter, combine_filters, derive_filter
from simspark.plans import expr as X
from simspark.plans.expr import Best, BagPred, Empty, Expr, FilterJoin, Join, Map, Merge, ObjPred, Rank, Relation, RDiff, RProject, RSelect, RUnion, Select, SharedScan, Subtract, TauPred, TopN, possible_taus, singleton_bags


@dataclass
class Context:
    """What guards may know: the database of each engine, sizes, whether inexact rules are allowed."""

    databases: dict[str, str] = field(default_factory=dict)
    sizes: dict[str, int] = field(default_factory=dict)
    query_holds: Callable[[ObjPred], bool | None] = lambda p: None
    allow_approximate: bool = False
    disjoint: Callable[[Expr, Expr], bool] = lambda a, b: False


@dataclass(frozen=True)
class Rule:
    name: str
    kind: str
    apply: Callable[[Expr, Context], Expr | None]


RULES: list[Rule] = []


def rule(name: str, kind: str = "equal"):
    def add(fn):
        RULES.append(Rule(name, kind, fn))
        return fn

    return add


_COST = {TauPred: 0, ObjPred: 1, BagPred: 2}


@rule("R1")
def _cheap_first(e, c):
    if isinstance(e, Select) and isinstance(e.child, Select) and _COST[type(e.pred)] > _COST[type(e.child.pred)]:
        return Select(e.child.pred, Select(e.pred, e.child.child))


@rule("R3i-ii")
def _query_object(e, c):
    if isinstance(e, Select) and isinstance(e.pred, ObjPred) and e.pred.side == "q" and isinstance(e.child, Rank):
        known = c.query_holds(e.pred)
        return None if known is None else e.child if known else Empty()


@rule("R3iii")
def _into_database(e, c):
    if isinstance(e, Select) and isinstance(e.pred, ObjPred) and e.pred.side == "o" and isinstance(e.child, Rank) and e.child.n is None:
        return replace(e.child, where=(*e.child.where, e.pred))


@rule("R3iii-finite", "contains")
def _into_bounded(e, c):
    if isinstance(e, Select) and isinstance(e.pred, ObjPred) and e.pred.side == "o" and isinstance(e.child, Rank) and e.child.n is not None:
        return replace(e.child, where=(*e.child.where, e.pred))


@rule("R4")
def _fold_labels(e, c):
    if isinstance(e, Select) and isinstance(e.pred, TauPred) and (t := possible_taus(e.child)) is not None:
        held = [e.pred.holds(x) for x in t]
        return e.child if all(held) and held else Empty() if not any(held) else None


@rule("R5")
def _push_object(e, c):
    if not (isinstance(e, Select) and isinstance(e.pred, ObjPred)):
        return None
    p, m = e.pred, e.child
    if isinstance(m, Join | Merge):
        return replace(m, left=Select(p, m.left), right=Select(p, m.right))
    if isinstance(m, Subtract) and not isinstance(m.right, X.View):  # on both sides: the right one gets smaller too
        return Subtract(Select(p, m.left), Select(p, m.right))
    if isinstance(m, Map):
        return Map(m.f, Select(p, m.child))


@rule("R5a")
def _object_into_relation(e, c):
    """Object selections go through the relational operators and, at a relation, into its measure."""
    if isinstance(e, X.RWhere):
        m = e.child
        if isinstance(m, Relation):
            return replace(m, child=Select(e.pred, m.child))
        if isinstance(m, RUnion | RDiff | X.RIntersect | X.RJoin):  # both sides hold the same pairs in what is kept
            return replace(m, left=X.RWhere(e.pred, m.left), right=X.RWhere(e.pred, m.right))
        if isinstance(m, RSelect):
            return replace(m, child=X.RWhere(e.pred, m.child))
        if isinstance(m, X.RProduct) and e.pred.side == "q":
            return replace(m, left=X.RWhere(e.pred, m.left), right=X.RWhere(e.pred, m.right))


@rule("R5a-left")
def _object_left_of_subtract(e, c):
    """The form that leaves the subtracted side alone, for a side that others share."""
    if isinstance(e, Select) and isinstance(e.pred, ObjPred) and isinstance(e.child, Subtract) and isinstance(e.child.right, X.View):
        return Subtract(Select(e.pred, e.child.left), e.child.right)


@rule("R10c")
def _value_through_sets(e, c):
    if isinstance(e, RSelect) and isinstance(e.child, RUnion | RDiff | X.RIntersect):
        return replace(e.child, left=RSelect(e.op, e.value, e.child.left), right=RSelect(e.op, e.value, e.child.right))


@rule("R6")
def _push_label(e, c):
    if isinstance(e, Select) and isinstance(e.pred, TauPred):
        m = e.child
        if isinstance(m, Merge):
            return Merge(Select(e.pred, m.left), Select(e.pred, m.right))
        if isinstance(m, Map):
            return Map(m.f, Select(e.pred, m.child))
        if isinstance(m, Subtract):
            return Subtract(Select(e.pred, m.left), m.right)


def splits(op: str, p: TauPred, left, right) -> bool:
    """P(t1 op t2) exactly when P(t1) and P(t2), for all label sets present."""
    return all(p.holds(combine_taus(op, a, b)) == (p.holds(a) and p.holds(b)) for a in left for b in right)


@rule("R7-R9a")
def _label_through_join(e, c):
    if isinstance(e, Select) and isinstance(e.pred, TauPred) and isinstance(e.child, Join):
        j = e.child
        a, b = possible_taus(j.left), possible_taus(j.right)
        if a and b and splits(j.op, e.pred, a, b):
            return replace(j, left=Select(e.pred, j.left), right=Select(e.pred, j.right))


@rule("R9b")
def _label_left_of_difference(e, c):
    if isinstance(e, Select) and isinstance(e.pred, TauPred) and isinstance(e.child, Join) and e.child.op == "difference":
        j = e.child
        a, b = possible_taus(j.left), possible_taus(j.right)
        if a and b and not {x for t in a for x in t} & {x for t in b for x in t}:
            return replace(j, left=Select(e.pred, j.left))


@rule("R7p")
def _prune_labels(e, c):
    """Stored measures lose label sets that cannot end in a wanted one; the selection stays above."""
    if isinstance(e, Select) and isinstance(e.pred, TauPred) and isinstance(e.child, Join):
        j = e.child
        a, b = possible_taus(j.left), possible_taus(j.right)
        if a is None or b is None:
            return None
        use = [(x, y) for x in a for y in b if e.pred.holds(combine_taus(j.op, x, y))]
        if not use:
            return Empty()
        keep = [frozenset(x for x, _ in use), frozenset(y for _, y in use)]
        new = [_only(s, k) if k != t else s for s, k, t in zip((j.left, j.right), keep, (a, b), strict=True)]
        if [*new] != [j.left, j.right]:
            return Select(e.pred, replace(j, left=new[0], right=new[1]))


def _only(m: Expr, taus) -> Expr:
    parts = [Select(TauPred("is", t), m) for t in sorted(taus)]
    out = parts[0]
    for p in parts[1:]:
        out = Merge(out, p)
    return out


@rule("R10a")
def _value_into_relation(e, c):
    if isinstance(e, RSelect) and isinstance(e.child, Relation):
        r = e.child
        return replace(r, child=Select(BagPred(r.f, e.op, e.value), r.child))


@rule("R10b")
def _value_through_map(e, c):
    if isinstance(e, Select) and isinstance(e.pred, BagPred) and isinstance(e.child, Map):
        return Map(e.child.f, Select(replace(e.pred, inner=(e.child.f, *e.pred.inner)), e.child.child))


@rule("R11")
def _top_through_project(e, c):
    if isinstance(e, TopN) and isinstance(e.child, RProject) and e.child.columns[:2] == ("q_id", "o_id") and e.child.columns[-1] == "score":
        return replace(e.child, child=TopN(e.n, e.child.child))


@rule("R12")
def _top_over_union(e, c):
    if isinstance(e, TopN) and isinstance(e.child, RUnion) and not (isinstance(e.child.left, TopN) and e.child.left.n == e.n):
        return TopN(e.n, RUnion(TopN(e.n, e.child.left), TopN(e.n, e.child.right)))


@rule("R13")
def _top_over_difference(e, c):
    if isinstance(e, TopN) and isinstance(e.child, RDiff) and not isinstance(e.child.left, TopN):
        size = c.sizes.get(repr(e.child.right))
        if size is not None:
            return TopN(e.n, RDiff(TopN(e.n + size, e.child.left), e.child.right))


@rule("R14")
def _top_into_measure(e, c):
    if isinstance(e, TopN) and isinstance(e.child, Relation):
        r = e.child
        return replace(r, child=Best(e.n, r.tau, r.f, r.child))


@rule("R15", "contains")
def _select_under_top(e, c):
    if isinstance(e, RSelect) and isinstance(e.child, TopN):
        return TopN(e.child.n, RSelect(e.op, e.value, e.child.child))


@rule("R16")
def _label_under_best(e, c):
    if isinstance(e, Best) and isinstance(e.child, Select) and isinstance(e.child.pred, TauPred):
        return replace(e, child=e.child.child) if e.child.pred.holds(e.tau) else Empty()
    if isinstance(e, Select) and isinstance(e.pred, TauPred) and isinstance(e.child, Best):
        return e.child if e.pred.holds(e.child.tau) else Empty()


@rule("R17", "contains")
def _object_under_best(e, c):
    if isinstance(e, Select) and isinstance(e.pred, ObjPred) and isinstance(e.child, Best):
        return replace(e.child, child=Select(e.pred, e.child.child))


@rule("R18")
def _threshold_under_best(e, c):
    """A lower bound on the same g keeps a prefix of the order, so it may go below."""
    if isinstance(e, Select) and isinstance(e.pred, BagPred) and isinstance(e.child, Best) and e.pred.op in (">=", ">") and e.pred.g == e.child.g and not e.pred.inner:
        return replace(e.child, child=Select(e.pred, e.child.child))


@rule("R18-any", "contains")
def _value_under_best(e, c):
    if isinstance(e, Select) and isinstance(e.pred, BagPred) and isinstance(e.child, Best):
        return replace(e.child, child=Select(e.pred, e.child.child))


@rule("R19")
def _best_of_rank(e, c):
    if isinstance(e, Best) and isinstance(e.child, Rank):
        r = e.child
        if r.tau != e.tau:
            return Empty()
        if r.n is not None and e.n >= r.n:
            return r
        if r.f.order_preserving and r.f.direction > 0 and e.g.c1 and e.g.strict:
            return replace(r, n=e.n)


@rule("R20")
def _best_over_merge(e, c):
    """Only for disjoint objects, or functions that adding never lowers; then bags are completed."""
    if isinstance(e, Best) and isinstance(e.child, Merge):
        m = e.child
        if isinstance(m.left, Best) and isinstance(m.right, Best):
            return None
        limited = Merge(Best(e.n, e.tau, e.g, m.left), Best(e.n, e.tau, e.g, m.right))
        if c.disjoint(m.left, m.right):
            return replace(e, child=limited)
        if e.g.inflationary and e.g.name.startswith(("max", "2^max")):
            return X.Completed(replace(e, child=limited), m)


@rule("R21")
def _best_through_map(e, c):
    if isinstance(e, Best) and isinstance(e.child, Map) and e.g.name in ("min", "max", "avg", "only", "sum"):
        return Map(e.child.f, Best(e.n, e.tau, e.child.f, e.child.child))  # of a singleton these are the member


@rule("R22", "approximate")
def _best_below_join(e, c):
    if c.allow_approximate and isinstance(e, Best) and isinstance(e.child, Join) and not isinstance(e.child.left, Best):
        j = e.child
        a, b = possible_taus(j.left), possible_taus(j.right)
        if a and b and len(a) == len(b) == 1:
            return replace(e, child=replace(j, left=Best(e.n, next(iter(a)), e.g, j.left), right=Best(e.n, next(iter(b)), e.g, j.right)))


@rule("R22b", "approximate")
def _best_of_pairs_below_join(e, c):
    """The second form, over all pairs of label sets that make the wanted one: each pair's join is limited, too."""
    if not (c.allow_approximate and isinstance(e, Best) and isinstance(e.child, Join)):
        return None
    j = e.child
    a, b = possible_taus(j.left), possible_taus(j.right)
    if not a or not b or len(a) * len(b) < 2:
        return None
    own = [(x, y) for x in sorted(a) for y in sorted(b) if combine_taus(j.op, x, y) == e.tau]
    parts = [Best(e.n, e.tau, e.g, replace(j, left=Best(e.n, x, e.g, j.left), right=Best(e.n, y, e.g, j.right))) for x, y in own]
    out = parts[0] if parts else Empty()
    for p in parts[1:]:
        out = Merge(out, p)
    return replace(e, child=out)


def _ranks(j: Expr) -> bool:
    return isinstance(j, Join) and j.op == "union" and all(isinstance(x, Rank) and x.f.order_preserving and x.f.direction > 0 for x in (j.left, j.right))


@rule("R23")
def _early_top(e, c):
    if isinstance(e, Best) and _ranks(e.child) and e.g.on_pairs and possible_taus(e.child) == {e.tau}:
        return FilterJoin(e.child.left, e.child.right, e.g, n=e.n)


def _stop(p) -> Filter | None:
    """The stop rule of a selection by value: that of its function, or one declared for it."""
    return derive_filter(p.g, p.op, p.value) if isinstance(p, BagPred) and not p.inner else None


def _checked(p: BagPred, f: Filter, stopped: Expr) -> Expr:
    """A stop rule that says less than the selection leaves it to be checked."""
    return stopped if f.z == p.g and p.op == ">=" else Select(p, stopped)


@rule("R24")
def _early_value(e, c):
    if isinstance(e, Select) and _ranks(e.child) and (f := _stop(e.pred)) is not None:
        return _checked(e.pred, f, FilterJoin(e.child.left, e.child.right, f.z, lb=f.lb))


@rule("R24-and")
def _tighter(e, c):
    """Of two bounds on one function the higher stops the join."""
    if isinstance(e, Select) and isinstance(e.child, FilterJoin) and e.child.lb is not None and (f := _stop(e.pred)) is not None:
        both = combine_filters(Filter(e.child.g, e.child.lb), f)
        if len(both) == 1 and f.z == e.pred.g and e.pred.op == ">=":
            return replace(e.child, lb=both[0].lb)


@rule("R25")
def _early_rank(e, c):
    if isinstance(e, Select) and isinstance(e.child, Rank) and e.child.f.order_preserving and (f := _stop(e.pred)) is not None and f.z.strict:
        return _checked(e.pred, f, X.FilterRank(e.child, f.z, f.lb))


@rule("R26")
def _empty(e, c):
    kids = e.children
    if not any(isinstance(k, Empty) for k in kids):
        return None
    if isinstance(e, Merge):
        return e.right if isinstance(e.left, Empty) else e.left
    if isinstance(e, Subtract):
        return e.left if isinstance(e.right, Empty) else Empty()
    if isinstance(e, Join | Select | Map | Best | FilterJoin | SharedScan):
        return Empty()


@rule("R27")
def _one_scan(e, c):
    if isinstance(e, Join) and e.op == "union" and isinstance(e.left, Rank) and isinstance(e.right, Rank) and e.left.n is e.right.n is None and e.left.where == e.right.where:
        a, b = c.databases.get(e.left.engine), c.databases.get(e.right.engine)
        if a is not None and a == b:
            return SharedScan(e.left, e.right)


@rule("R30")
def _reassociate(e, c):
    """(a x b) x c to a x (b x c) where each side has one label set and c is the smaller."""
    if isinstance(e, Join) and e.op in ("union", "intersection") and isinstance(e.left, Join) and e.left.op == e.op:
        parts = (e.left.left, e.left.right, e.right)
        if all((t := possible_taus(p)) and len(t) == 1 for p in parts):
            size = lambda p: c.sizes.get(repr(p), 1 << 60)
            if size(parts[2]) < size(parts[0]):
                return Join(e.op, parts[0], Join(e.op, parts[1], parts[2]))


def digestible(e: Expr) -> bool:
    """Whether all bag functions of a measure can work on (n, sum, min, max) instead of bags."""
    for x in e.walk():
        if isinstance(x, Select) and isinstance(x.pred, BagPred) and (x.pred.g.digest is None or x.pred.inner):
            return False
        if isinstance(x, Best) and x.g.digest is None or isinstance(x, Map) and x.f.digest is None:
            return False
        if not isinstance(x, Select | Best | Map | Merge | Join | Subtract | Rank | X.Lit | X.View):
            return False
    return True


@rule("R29")
def _digests(e, c):
    """Where only min, max, average, sum and count are asked of united bags, four numbers take their place."""
    if isinstance(e, Relation) and e.f.digest is not None and not isinstance(e.child, X.Digested) and any(isinstance(x, Merge) for x in e.child.walk()) and digestible(e.child):
        return replace(e, child=X.Digested(e.child))


def valid_singletons(e: Expr) -> list[str]:
    """Uses of functions of single members on bags that may have more."""
    return [x.f.name for x in e.walk() if isinstance(x, Map | Relation) and x.f.name in ("half", "only") and not singleton_bags(x.child)]
