"""Every rewrite rule against the plain evaluator on random measures; counterexamples must be refused."""

import random

import pytest

from simspark.functions import bags as B
from simspark.plans import expr as X
from simspark.plans.reference import evaluate
from simspark.plans.rules import RULES, Context

P, R, PR = ("p",), ("r",), ("p", "r")
TAUS = [(), P, R, PR]
GS = [B.MIN, B.MAX, B.AVG, B.SUM, B.mid(2), B.scaled_max(0.5), B.constant(1)]
SINGLE = [X.Rank("E", None, P, B.IDENTITY), X.Rank("I", None, R, B.IDENTITY), X.Rank("E", 3, P, B.IDENTITY), X.Rank("I", 2, R, B.IDENTITY)]


def measure(rng, taus):
    out = {}
    for o in range(5):
        for t in taus:
            if rng.random() < 0.6:
                out["q", o, t] = tuple(sorted(rng.randrange(11) / 10 for _ in range(rng.randint(1, 3))))
    return out


def env_of(rng):
    env = {n: measure(rng, t) for n, t in (("mp", [P]), ("mr", [R]), ("mx", TAUS), ("my", TAUS))}
    env |= {e: {o: rng.randrange(11) / 10 for o in range(8) if rng.random() < 0.8} for e in ("E", "I")}
    return env


def lits():
    return [X.Lit("mp", frozenset({P})), X.Lit("mr", frozenset({R})), X.Lit("mx", frozenset(TAUS)), X.Lit("my", frozenset(TAUS))]


def some(rng, depth):
    if depth == 0 or rng.random() < 0.2:
        return rng.choice([*lits(), *SINGLE, X.Empty()] if rng.random() < 0.9 else [X.Empty()])
    a, b = some(rng, depth - 1), some(rng, depth - 1)
    kind = rng.randrange(8)
    if kind < 2:
        return X.Join(rng.choice(["union", "intersection", "difference"]), a, b)
    return [X.Merge(a, b), X.Subtract(a, b), X.Select(pred(rng), a), X.Map(rng.choice(GS), a), X.Best(rng.randint(0, 4), rng.choice(TAUS), rng.choice(GS), a), X.Select(pred(rng), a)][kind - 2]


def pred(rng):
    kind = rng.randrange(3)
    if kind == 0:
        return X.ObjPred(*rng.choice([("o", "o_id", "<", 3), ("o", "o_id", "=", 2), ("q", "q_id", "=", "q"), ("q", "q_id", "=", "z")]))
    if kind == 1:
        return X.TauPred(*rng.choice([("is", P), ("is", PR), ("contains", "p"), ("subset", ("p",)), ("size", 1), ("is", ())]))
    return X.BagPred(rng.choice(GS), rng.choice([">=", "<"]), rng.randrange(11) / 10)


def rooted(rng):
    """Shapes that rules start from, more often than chance makes them."""
    m = some(rng, 2)
    lit = rng.choice(lits()[:2])
    rank = rng.choice(SINGLE)
    rel = X.Relation(rng.choice(GS), rng.choice(TAUS), m)
    rel2 = X.Relation(rng.choice(GS), rng.choice(TAUS), some(rng, 1))
    n = rng.randint(1, 4)
    g = rng.choice(GS)
    obj = X.ObjPred(*rng.choice([("o", "o_id", "<", 3), ("o", "o_id", "=", 2), ("q", "q_id", "=", "z")]))
    return rng.choice([
        m, X.Select(pred(rng), rank), X.Select(pred(rng), X.Select(pred(rng), m)), X.RSelect(">=", 0.5, rel), X.TopN(n, rel), X.TopN(n, X.RUnion(rel, rel2)),
        X.Select(pred(rng), X.Merge(*rng.sample(lits(), 2))), X.Select(pred(rng), X.Map(g, rng.choice(lits()))), X.Select(pred(rng), X.Subtract(*rng.sample(lits(), 2))),
        X.Join("union", *SINGLE[:2]), X.Select(X.TauPred(*rng.choice([("is", P), ("contains", "p"), ("size", 1)])), X.Join("difference", *lits()[:2])),
        X.TopN(n, X.RProject(("q_id", "o_id", "score"), rel)), X.RSelect(">=", 0.5, X.TopN(n, rel)), X.Best(n, rank.tau, g, rank), X.Best(n, R, g, rank),
        X.Best(n, P, g, X.Merge(lits()[0], X.Select(X.TauPred("is", P), lits()[2]))), X.Best(n, P, rng.choice([B.MIN, B.MAX, B.AVG]), X.Map(g, lits()[0])),
        X.Best(n, PR, g, X.Join("union", SINGLE[0], SINGLE[1])), X.Select(X.BagPred(g, ">=", 0.5), X.Join("union", SINGLE[0], SINGLE[3])), X.Select(X.BagPred(B.MIN, ">=", 0.5), rank),
        X.Best(n, P, g, X.Select(pred(rng), lit)), X.Select(pred(rng), X.Best(n, P, g, lits()[0])), X.Select(pred(rng), X.Join(rng.choice(["union", "intersection", "difference"]), *rng.sample(lits(), 2))),
        X.Join("union", X.Join("union", SINGLE[0], SINGLE[1]), X.Lit("mp", frozenset({P}))), X.Select(X.BagPred(B.MAX, ">=", 0.5), X.Best(n, P, B.MAX, lits()[0])), X.TopN(n, X.RDiff(rel, rel2)),
        X.RWhere(obj, rng.choice([rel, X.RUnion(rel, rel2), X.RDiff(rel, rel2), X.RIntersect(rel, rel2), X.RJoin(g, rel, rel2), X.RSelect(">=", 0.5, rel)])), X.RSelect(">=", 0.3, rng.choice([X.RUnion, X.RDiff, X.RIntersect])(rel, rel2)),
        X.Select(obj, X.Subtract(lit, X.View("v", m))), X.Relation(g, P, X.Merge(lits()[0], lits()[2])), X.Select(X.BagPred(B.MIN, ">=", 0.4), X.FilterJoin(SINGLE[0], SINGLE[1], B.MIN, lb=0.6)), X.RWhere(obj, X.RProduct(rel, rel2)),
    ])


def context(e, env):
    sizes = {}
    for x in e.walk():
        if isinstance(x, X.RDiff):
            sizes[repr(x.right)] = len(evaluate(x.right, env))
        if isinstance(x, X.Lit):
            sizes[repr(x)] = len(env[x.name])
    objects = lambda m: {k[:2] for k in evaluate(m, env)}
    return Context({"E": "db", "I": "db"} if env["E"].keys() == env["I"].keys() else {}, sizes, lambda p: p.value == "q", disjoint=lambda a, b: not objects(a) & objects(b))


@pytest.fixture(scope="module")
def trials():
    rng, out = random.Random(4), []
    for _ in range(12_000):
        env, e = env_of(rng), rooted(rng)
        if rng.random() < 0.3:
            env["I"] = {o: rng.randrange(11) / 10 for o in env["E"]}
        out.append((e, env))
    return out


@pytest.mark.parametrize("rule", RULES, ids=lambda r: r.name)
def test_rule(rule, trials):
    matched = 0
    for e, env in trials:
        new = rule.apply(e, context(e, env))
        if new is None:
            continue
        matched += 1
        a, b = evaluate(e, env), evaluate(new, env)
        if rule.kind == "equal":
            assert a == b, (rule.name, e, new, env)
        elif rule.kind == "contains":
            assert set(a) <= set(b), (rule.name, e, new)
    if rule.kind != "approximate":
        assert matched >= 20, (rule.name, matched)


def rule(name):
    return next(r for r in RULES if r.name == name)


def test_truncated_join_is_not_exact():
    env = {"E": {1: 0.9, 2: 0.8}, "I": {3: 0.9, 2: 0.8}}
    e = X.Best(1, PR, B.MIN, X.Join("union", SINGLE[0], SINGLE[1]))
    assert rule("R22").apply(e, Context()) is None
    cut = rule("R22").apply(e, Context(allow_approximate=True))
    assert evaluate(e, env) and not evaluate(cut, env)
    assert evaluate(rule("R23").apply(e, Context()), env) == evaluate(e, env)


def test_limited_merge_is_refused():
    e = X.Best(1, P, B.MIN, X.Merge(X.Lit("a", frozenset({P})), X.Lit("b", frozenset({P}))))
    assert rule("R20").apply(e, Context()) is None


def test_limited_merge_by_max_completes_bags():
    env = {"a": {("q", 1, P): (0.9,), ("q", 2, P): (0.8,)}, "b": {("q", 3, P): (0.95,), ("q", 4, P): (0.2,), ("q", 1, P): (0.1,)}}
    e = X.Best(2, P, B.MAX, X.Merge(X.Lit("a", frozenset({P})), X.Lit("b", frozenset({P}))))
    got = evaluate(rule("R20").apply(e, Context()), env)
    assert got == {("q", 3, P): (0.95,), ("q", 1, P): (0.1, 0.9)}


def test_constant_function_keeps_rank():
    assert rule("R19").apply(X.Best(1, P, B.constant(1), X.Rank("E", None, P)), Context()) is None


def test_label_pushed_through_different_labels_is_refused():
    j = X.Select(X.TauPred("is", PR), X.Join("union", *lits()[:2]))
    assert rule("R7-R9a").apply(j, Context()) is None


def test_one_branch_remains():
    a, b = X.Rank("E", None, P, B.IDENTITY), X.Rank("I", None, R, B.IDENTITY)
    from simspark.plans.optimizer import optimize

    e = X.Best(5, P, B.MAX, X.Merge(X.Select(X.TauPred("is", P), a), X.Select(X.TauPred("is", R), X.Merge(b, a))))
    assert not any(isinstance(x, X.Empty) for x in optimize(e).expr.walk())
    gone = X.Best(5, P, B.MAX, X.Merge(X.Select(X.TauPred("is", P), a), X.Select(X.TauPred("is", P), b)))
    assert "I" not in [x.engine for x in optimize(gone).expr.walk() if isinstance(x, X.Rank)]


@pytest.mark.parametrize("g", [B.mid(2)])
def test_order_after_adding_is_not_kept(g):
    assert g([0, 10]) > g([4.5, 5]) and g([0, 10, 10]) <= g([4.5, 5, 10]) and g.c2 == "singleton"


def test_optimizer_keeps_answers(trials):
    from simspark.plans.optimizer import optimize

    for i, (e, env) in enumerate(trials[:300]):
        for mode in ("heuristic", "search"):
            if mode == "search" and i % 10:
                continue
            new = optimize(e, mode, context(e, env), beam=3, max_plans=40).expr
            assert evaluate(new, env) == evaluate(e, env), (mode, e, new)
