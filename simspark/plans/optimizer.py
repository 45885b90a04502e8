"""Search over rewrites: none, the fixed heuristic, or a pruned generate-and-search by cost."""

from __future__ import annotations

from dataclasses import dataclass, field

from simspark.plans import expr as X
from simspark.plans.cost import CostEstimate, Stats, estimate
from simspark.plans.graph import ViewCatalog, compact_leaves, use_views
from simspark.plans.rules import RULES, Context, Rule

_HEURISTIC = ["R26", "R4", "R6", "R16", "R1", "R3i-ii", "R5a", "R10c", "R3iii", "R5", "R5a-left", "R7-R9a", "R9b", "R10a", "R10b", "R14", "R18", "R19", "R20", "R21", "R27", "R23", "R24", "R24-and", "R25", "R29"]


@dataclass
class Plan:
    expr: X.Expr
    trace: list[str] = field(default_factory=list)
    cost: CostEstimate | None = None


def _once(e: X.Expr, rules: list[Rule], c: Context) -> tuple[X.Expr, str] | None:
    """The first rule, in order, that applies anywhere; so simplifications are done before the rest begins."""
    for r in rules:
        if (new := _anywhere(e, r, c)) is not None:
            return new, r.name
    return None


def _anywhere(e: X.Expr, r: Rule, c: Context) -> X.Expr | None:
    new = r.apply(e, c)
    if new is not None and new != e:
        return new
    for i, k in enumerate(e.children):
        if (got := _anywhere(k, r, c)) is not None:
            kids = list(e.children)
            kids[i] = got
            return e.with_children(*kids)
    return None


def _all(e: X.Expr, rules: list[Rule], c: Context) -> list[tuple[X.Expr, str]]:
    out = [(new, r.name) for r in rules if (new := r.apply(e, c)) is not None and new != e]
    for i, k in enumerate(e.children):
        for new, name in _all(k, rules, c):
            kids = list(e.children)
            kids[i] = new
            out.append((e.with_children(*kids), name))
    return out


def optimize(e: X.Expr, mode: str = "heuristic", context: Context | None = None, stats: Stats | None = None, beam: int = 8, max_plans: int = 500, views: ViewCatalog | None = None) -> Plan:
    """``naive``: as written.  ``heuristic``: push, stop early, share engine calls.  ``search``: by cost.

    ``views`` are stored sub-queries, used for the query as written and again for the plan found.
    """
    c, s = context or Context(), stats or Stats()
    if mode == "naive":
        return Plan(e)
    if views is not None:
        given = use_views(e, views)
        plan = optimize(given, mode, c, s, beam, max_plans)
        final = use_views(plan.expr, views)
        return Plan(final, [*(["R28"] if given != e else []), *plan.trace, *(["R28"] if final != plan.expr else [])], _cost(final, s))
    exact = [r for r in RULES if r.kind == "equal" or (r.kind == "approximate" and c.allow_approximate)]
    if mode == "heuristic":
        by = {r.name: r for r in exact}
        use, trace = [by[n] for n in _HEURISTIC if n in by], []
        for _ in range(200):
            if not (got := _once(e, use, c)):
                break
            e, name = got
            trace.append(name)
        shared = compact_leaves(e)
        return Plan(shared, [*trace, *(["share"] if shared != e else [])], _cost(shared, s))
    best = Plan(e, [], _cost(e, s))
    front, seen = [best], {X.canonical(e)}
    while front and len(seen) < max_plans:
        found = []
        for p in front:
            for new, name in _all(p.expr, exact, c):
                key = X.canonical(new)
                if key not in seen:
                    seen.add(key)
                    found.append(Plan(new, [*p.trace, name], _cost(new, s)))
        found.sort(key=lambda p: p.cost.time)
        front = found[:beam]
        if front and front[0].cost.time < best.cost.time:
            best = front[0]
    shared = compact_leaves(best.expr)
    return Plan(shared, [*best.trace, *(["share"] if shared != best.expr else [])], _cost(shared, s))


def _cost(e: X.Expr, s: Stats) -> CostEstimate:
    return estimate(e, s, set())


class PreparedQuery:
    """A fixed query whose plan is found once."""

    def __init__(self, e: X.Expr, **how):
        self.plan = optimize(e, **how)

    def run(self, runtime):
        return runtime.run(self.plan.expr)


def explain(p: Plan) -> str:
    lines = ["rules: " + (", ".join(p.trace) or "none")]
    if p.cost:
        lines.append(f"estimate: {p.cost.total_card:g} rows, time {p.cost.time:g}, {p.cost.objects:g} objects")

    def show(e: X.Expr, depth: int) -> None:
        what = type(e).__name__ + "".join(f" {f}={getattr(v, 'name', v)!r}" for f in e.__dataclass_fields__ if not isinstance(v := getattr(e, f), X.Expr) and f not in ("where",) or (f == "where" and v))
        lines.append("  " * depth + what)
        for k in e.children:
            show(k, depth + 1)

    show(p.expr, 0)
    return "\n".join(lines)
