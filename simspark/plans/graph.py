"""Query graphs: sharing of equal sub-queries, containment, and what sharing does to pushing selections."""

from __future__ import annotations

from dataclasses import dataclass, field

from simspark.plans import expr as X

_UNARY = (X.Select, X.Map, X.Best, X.Relation, X.TopN, X.RSelect, X.RProject, X.FilterRank)


@dataclass
class Node:
    expr: X.Expr  # a leaf, a binary operator, or what a view stores
    edges: list[tuple[tuple[X.Expr, ...], int]] = field(default_factory=list)  # (unary labels from the top, child)
    view: bool = False


@dataclass
class QueryGraph:
    """A rooted graph; unary operators are edge labels, shared nodes are views."""

    nodes: dict[int, Node] = field(default_factory=dict)
    root: tuple[tuple[X.Expr, ...], int] = ((), 0)

    @classmethod
    def from_expr(cls, e: X.Expr, share: str = "none") -> QueryGraph:
        """``share``: none, leaves (identical engine calls) or equal (any equivalent sub-query)."""
        g, known = cls(), {}

        def add(x: X.Expr) -> tuple[tuple[X.Expr, ...], int]:
            labels = []
            while isinstance(x, _UNARY):
                labels.append(x)
                x = x.children[0]
            key = X.canonical(x)
            sharable = share == "equal" or (share == "leaves" and not x.children)
            if sharable and key in known:
                g.nodes[known[key]].view = True
                return tuple(labels), known[key]
            at = len(g.nodes)
            g.nodes[at] = node = Node(x)
            if sharable:
                known[key] = at
            node.edges = [add(c) for c in x.children]
            return tuple(labels), at

        g.root = add(e)
        if share != "none":
            g._move_common_labels()
        return g

    def _move_common_labels(self) -> None:
        """Where all edges into a view begin, next to it, with the same label, the view stores its result."""
        for at, node in self.nodes.items():
            while node.view:
                into = self._into(at)
                last = {e[0][-1].with_children(X.Empty()) if e[0] else None for e in into}
                if len(last) != 1 or None in last:
                    break
                top = next(e[0][-1] for e in into)
                node.expr = top.with_children(node.expr)
                for n in self.nodes.values():
                    n.edges = [((lab[:-1], c) if c == at else (lab, c)) for lab, c in n.edges]
                if self.root[1] == at:
                    self.root = (self.root[0][:-1], at)

    def _into(self, at: int) -> list[tuple[tuple[X.Expr, ...], int]]:
        return [e for n in self.nodes.values() for e in n.edges if e[1] == at] + ([self.root] if self.root[1] == at else [])

    def incoming(self, at: int) -> int:
        return len(self._into(at))

    def views(self) -> dict[int, X.Expr]:
        return {k: n.expr for k, n in self.nodes.items() if n.view}

    def leaf_calls(self) -> int:
        return sum(isinstance(x, X.Rank) for n in self.nodes.values() for x in ([n.expr] if not n.edges else []) for x in x.walk())

    def validate(self) -> list[str]:
        """Problems: unreachable nodes, cycles, wrong numbers of children, unmarked sharing."""
        out, seen, path = [], set(), set()

        def visit(at: int) -> None:
            if at in path:
                out.append(f"cycle at {at}")
                return
            if at in seen:
                return
            seen.add(at)
            path.add(at)
            for _, c in self.nodes[at].edges:
                visit(c)
            path.discard(at)

        visit(self.root[1])
        out += [f"unreachable {k}" for k in self.nodes if k not in seen]
        out += [f"shared but no view: {k}" for k, n in self.nodes.items() if self.incoming(k) > 1 and not n.view]
        return out

    def to_expr(self) -> X.Expr:
        """The tree again; shared nodes become View nodes of one name."""

        def build(edge) -> X.Expr:
            labels, at = edge
            node = self.nodes[at]
            inner = node.expr
            stored = []
            while isinstance(inner, _UNARY):
                stored.append(inner)
                inner = inner.children[0]
            e = inner.with_children(*map(build, node.edges)) if node.edges else inner
            for lab in reversed(stored):
                e = lab.with_children(e)
            if node.view:
                e = X.View(f"v{at}", e)
            for lab in reversed(labels):
                e = lab.with_children(e)
            return e

        return build(self.root)

    def push_through(self, at: int) -> bool:
        """A selection may pass a node only if one edge enters it; else the sub-graph must be duplicated."""
        return self.incoming(at) == 1


def compact_leaves(e: X.Expr) -> X.Expr:
    return QueryGraph.from_expr(e, "leaves").to_expr()


def compact_equal(e: X.Expr) -> X.Expr:
    return QueryGraph.from_expr(e, "equal").to_expr()


def contains(big: X.Expr, small: X.Expr) -> list[X.Expr] | None:
    """Compensating operators (from the top) that make ``small`` out of ``big``, if its rows are among big's."""
    if X.equivalent(big, small):
        return []
    if isinstance(small, X.Select):
        inner = contains(big, small.child)
        return None if inner is None else [small, *inner]
    if isinstance(big, X.Rank) and isinstance(small, X.Rank) and (big.engine, big.tau, big.f, big.where) == (small.engine, small.tau, small.f, small.where) and small.n is not None and (big.n is None or small.n <= big.n):
        from simspark.functions.bags import MAX

        return [X.Best(small.n, small.tau, MAX, X.Empty())]  # a rank is a prefix of a longer one
    return None


def compact_contained(e: X.Expr) -> X.Expr:
    """Shorter ranks of an engine are read from the longest one, which becomes a view."""
    ranks = {x for x in e.walk() if isinstance(x, X.Rank)}
    longest: dict = {}
    for r in ranks:
        key = (r.engine, r.tau, r.f, r.where)
        if key not in longest or (r.n is None) or (longest[key].n is not None and r.n > longest[key].n):
            longest[key] = r

    def go(x: X.Expr) -> X.Expr:
        if isinstance(x, X.Rank):
            big = longest[x.engine, x.tau, x.f, x.where]
            if big != x and (how := contains(big, x)) is not None:
                return how[0].with_children(big)
            return x
        return x.with_children(*map(go, x.children)) if x.children else x

    return compact_equal(go(e))


def push_selections(e: X.Expr, policy: str = "always") -> X.Expr:
    """Push object and label selections down; ``shared`` stops above nodes that several parents use."""
    from simspark.plans.rules import RULES, Context

    names = {"R1", "R3iii", "R4", "R5", "R6", "R7-R9a", "R9b", "R26"}
    use, ctx = [r for r in RULES if r.name in names], Context()
    counts: dict = {}
    for x in e.walk():
        counts[X.canonical(x)] = counts.get(X.canonical(x), 0) + 1

    def go(x: X.Expr) -> X.Expr:
        blocked = policy == "shared" and isinstance(x, X.Select) and counts.get(X.canonical(x.child), 0) > 1
        for r in use:
            if not blocked and (new := r.apply(x, ctx)) is not None and new != x:
                return go(new)
        return x.with_children(*map(go, x.children)) if x.children else x

    return go(e)


class ViewCatalog:
    """Stored sub-queries by name; a match tells what is left to do on a view's rows."""

    def __init__(self) -> None:
        self.views: dict[str, X.Expr] = {}
        self.cuts: dict[str, float] = {}

    def register(self, name: str, e: X.Expr, cut: float | None = None) -> None:
        """``cut``: the n-th best score of the unselected measure, needed to reuse a selected top-n."""
        self.views[name] = e
        if cut is not None:
            self.cuts[name] = cut

    def match(self, e: X.Expr) -> tuple[str, list[X.Expr], float | None] | None:
        for name, v in self.views.items():
            how = contains(v, e)
            if how is not None:
                return name, how, None
        # a selection of a top-n from a stored top-n of the selection: rows at or over the stored cut
        if isinstance(e, X.Select) and isinstance(e.child, X.Best):
            b = e.child
            for name, v in self.views.items():
                if isinstance(v, X.Best) and (v.n, v.tau, v.g) == (b.n, b.tau, b.g) and X.equivalent(v.child, X.Select(e.pred, b.child)) and name in self.cuts:
                    return name, [], self.cuts[name]
        return None


def use_views(e: X.Expr, catalog: ViewCatalog) -> X.Expr:
    """Rule R28: sub-queries that a stored view holds are read from it; the rest is done on its rows."""
    if isinstance(e, X.View):
        return e
    if (found := catalog.match(e)) is None:
        return e.with_children(*(use_views(k, catalog) for k in e.children)) if e.children else e
    name, how, cut = found
    out: X.Expr = X.View(name, catalog.views[name])
    if cut is not None:
        out = X.Select(X.BagPred(e.child.g, ">=", cut), out)
    for op in reversed(how):
        out = op.with_children(out)
    return out
