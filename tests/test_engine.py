"""Compiled plans, early stops, graphs, views, costs and plan shapes on Spark."""

import io
import random
from contextlib import redirect_stdout

import pytest
from pyspark.sql import functions as F

from simspark.functions import bags as B
from simspark.metrics import q_error, recall_at
from simspark.model import Measure
from simspark.operators import algebra, filters, relational
from simspark.plans import expr as X
from simspark.plans import graph as G
from simspark.plans.compile import Runtime
from simspark.plans.cost import CostEstimate, Stats, choose_selection_strategy, estimate
from simspark.plans.optimizer import PreparedQuery, explain, optimize
from simspark.plans.reference import evaluate
from simspark.plans.rules import valid_singletons
from simspark.sources import engines as S
from tests.test_rules import P, R, TAUS, env_of, some

SF = "/root/testdata/sf0.001"


def plan_of(df) -> str:
    out = io.StringIO()
    with redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def as_dict(m: Measure) -> dict:
    return {(r["q_id"], r["o_id"], tuple(r["tau"])): tuple(r["bag"]) for r in m.df.collect()}


def literal(spark, rows: dict) -> Measure:
    return Measure.literal(spark, [(q, o, t, b) for (q, o, t), b in rows.items()])


def test_compiled_plans_equal_plain_evaluation(spark):
    rng = random.Random(9)
    for _ in range(12):
        env = env_of(rng)
        e = some(rng, 3)
        if any(isinstance(x, X.Rank) for x in e.walk()) or isinstance(e, X.Empty):
            continue
        lits = {k: literal(spark, v) for k, v in env.items() if k.startswith("m")}
        for k in lits:
            lits[k].taus = frozenset({"mp": [P], "mr": [R]}.get(k, TAUS))
        got = as_dict(Runtime(spark, {}, lits).run(e))
        exp = evaluate(e, env)
        assert got.keys() == exp.keys()
        assert all(got[k] == pytest.approx(exp[k]) for k in exp)


def source(spark, rows, page):
    return filters.prepare(spark.createDataFrame([("q", o, s) for o, s in rows.items()], "q_id string, o_id long, score double"), page)


@pytest.mark.parametrize("g", [B.MIN, B.MAX, B.AVG, B.mid(2)], ids=lambda g: g.name)
def test_early_stops_are_exact(spark, g):
    rng = random.Random(g.name)
    for page, n in ((1, 1), (3, 4), (50, 100)):
        a, b = ({o: rng.randrange(21) / 20 for o in range(14) if rng.random() < 0.8} for _ in range(2))
        sa, sb = source(spark, a, page), source(spark, b, page)
        joined = sorted(((-round(g([a[o], b[o]]), 9), o) for o in a.keys() & b.keys()))
        got, m = filters.filter_join_topn(sa, sb, g, n, filters.BatchPolicy("fixed"))
        assert [(-r["score"], r["o_id"]) for r in got.orderBy(F.desc("score"), "o_id").collect()] == joined[:n]
        assert m.fetches <= filters.naive_metrics(sa, sb).fetches and m.tuples <= len(a) + len(b)
        got, _ = filters.filter_join_value(sa, sb, g, 0.5)
        assert {r["o_id"] for r in got.collect()} == {o for s, o in joined if -s >= 0.5}
        flat = [x.df.drop("stage") for x in (sa, sb)]
        assert [(-r["score"], r["o_id"]) for r in filters.inverted_topn(*flat, g, n, best=(1.0, 1.0)).collect()] == joined[:n]
        assert {r["o_id"] for r in filters.bounded_join(*flat, g, 0.5, (1.0, 1.0)).collect()} == {o for s, o in joined if -s >= 0.5}
    assert {r["o_id"] for r in filters.filter_rank(sa, 0.7)[0].collect()} == {o for o, s in a.items() if s >= 0.7}


def test_early_stop_refuses_unordered_functions(spark):
    with pytest.raises(ValueError):
        filters.filter_join_topn(source(spark, {1: 0.5}, 5), source(spark, {1: 0.5}, 5), B.register("odd", len, F.size), 1)
    assert filters.derive_filter(B.REGISTRY["odd"], ">=", 1) is None
    filters.register_filter("odd", B.MAX)
    assert filters.combine_filters(filters.derive_filter(B.REGISTRY["odd"], ">=", 1), filters.derive_filter(B.MAX, ">", 2))[0].lb == 2


def test_empty_sources(spark):
    none = spark.createDataFrame([], "q_id string, o_id long, score double")
    a = filters.prepare(none, 10)
    assert filters.filter_join_topn(a, source(spark, {1: 0.5}, 5), B.MIN, 3)[0].count() == 0
    assert filters.inverted_topn(none, none, B.MIN, 3).count() == 0


def test_measure_contract(spark):
    good = Measure.literal(spark, [("1", 2, ["b", "a"], [2, 1])])
    assert good.violations().count() == 0
    bad = Measure(spark.createDataFrame([("1", 2, ["b", "a"], [1.0]), ("1", 3, ["a"], [2.0, 1.0]), ("1", 4, ["a"], [1.0]), ("1", 4, ["a"], [1.0])], good.df.schema))
    assert bad.violations().count() == 3


def test_merge_multiplicity(spark):
    m = Measure.literal(spark, [("1", 2, ["a"], [0.5])])
    assert as_dict(algebra.merge(m, m)) == {("1", 2, ("a",)): (0.5, 0.5)}
    assert as_dict(algebra.merge(m, m, set_semantics=True)) == {("1", 2, ("a",)): (0.5,)}


def test_digest_answers_bag_functions(spark):
    m = Measure.literal(spark, [("1", 2, ["a"], [0.1, 0.4, 0.7]), ("1", 3, ["a"], [0.2])])
    d = m.digest()
    for g in (B.MIN, B.MAX, B.AVG, B.SUM, B.COUNT, B.mid(2)):
        a = [r[0] for r in d.orderBy("o_id").select(g.digest(F.col("digest"))).collect()]
        assert a == pytest.approx([r[0] for r in m.df.orderBy("o_id").select(g.column(F.col("bag"))).collect()])


@pytest.mark.parametrize("g", list(B.REGISTRY.values()), ids=lambda g: g.name)
def test_bag_functions_agree(spark, g):
    bags = [[0.3]] if g.name in ("only", "half") else [[0.3], [0.1, 0.5], [0.2, 0.2, 0.9, 1.0]]
    if g.name == "odd":
        pytest.skip("registered by a test")
    got = [r[0] for r in spark.createDataFrame([(b,) for b in bags], "bag array<double>").select(g.column(F.col("bag"))).collect()]
    assert got == pytest.approx([g(b) for b in bags])


def test_engine_contract(spark):
    d = spark.read.parquet(f"{SF}/documents.parquet")
    for e in (S.weighted_text(d), S.coverage(d), S.hits_text(d), S.frequency_text(d), S.set_overlap(d, ["the", "thing"])):
        ranked = [(r["o_id"], r["score"]) for r in e.rank(30).collect()]
        assert ranked == sorted(ranked, key=lambda r: (-r[1], r[0])) and len(ranked) == 30
        assert [(r["o_id"], r["score"]) for r in e.rank(10).collect()] == ranked[:10]
        assert all(0 <= s <= 100 for _, s in ranked) and e.rank(0).count() == 0 and e.rank().count() == d.count()
        pairs = e.rank(5).select("q_id", "o_id")
        assert sorted((r["o_id"], r["score"]) for r in e.pair_scores(pairs).collect()) == sorted(ranked[:5])
    assert not S.coverage(d).can_rank("vector")
    with pytest.raises(ValueError):
        S.udf_engine(d, "doc_id", "n_chars", len).over("true")
    asked = [X.ObjPred("o", "lang", "=", "en"), X.ObjPred("o", "color", "=", "red")]
    assert S.relax(S.coverage(d), asked) == (asked[:1], asked[1:]) and S.relax(S.udf_engine(d, "doc_id", "n_chars", len), asked) == ([], asked)


def test_stored_rankings_are_read_from_the_top(spark):
    """The same rows as full plans, with fewer page requests and rows read."""
    from simspark.workloads import paged

    for which in ("w1", "w2_orders_80", "w19", "w20_avg_5_100", "w20_min_50_1000"):
        (naive, whole), (early, part) = paged(spark, SF, which, "naive"), paged(spark, SF, which)
        assert sorted(map(tuple, naive.collect())) == sorted(map(tuple, early.collect())), which
        assert part.fetches <= whole.fetches and part.tuples <= whole.tuples, which
    assert paged(spark, SF, "w20_avg_5_100")[1].tuples < paged(spark, SF, "w20_avg_5_100", "naive")[1].tuples / 2


def test_short_lists_are_asked_first(spark):
    """The other engine scores the objects of the list, picked before its scan's texts are looked at."""
    from simspark.workloads import doc_engines

    rt = Runtime(spark, doc_engines(spark, SF))
    left, right = rt._bounded_first(optimize(X.Best(5, ("E", "I"), B.AVG, X.Join("union", X.Rank("E", None, ("E",)), X.Rank("I", 60, ("I",))))).expr)
    assert right.count() == left.count() == 60 and "In(doc_id" in plan_of(left)
    listed = right.select("o_id")
    assert rt.engines["E"].of_objects(listed).scores().count() == 60 and "LeftSemi" in plan_of(rt.engines["E"].of_objects(listed).scores())


def test_sharing_of_calls():
    from simspark.workloads import w3_expr

    e = w3_expr()
    shared = G.QueryGraph.from_expr(e, "leaves")
    assert (G.QueryGraph.from_expr(e).leaf_calls(), shared.leaf_calls()) == (6, 2) and not shared.validate()
    assert sorted(type(v).__name__ for v in shared.views().values()) == ["Rank", "Rank"]
    env = {"E": {i: i / 10 for i in range(10)}, "H": {i: (9 - i) / 10 for i in range(5)}}
    for how in (G.compact_leaves, G.compact_equal, G.compact_contained):
        assert evaluate(how(e), env) == evaluate(e, env)
    both = X.Merge(X.Rank("E", 3, ("x",)), X.Select(X.TauPred("size", 1), X.Rank("E", 8, ("x",))))
    assert evaluate(G.compact_contained(both), env) == evaluate(both, env)
    assert not shared.push_through(next(iter(shared.views())))
    sel = X.Merge(X.Select(X.ObjPred("o", "o_id", "<", 3), X.Merge(X.Rank("E", None, ("x",)), X.Rank("H", None, ("x",)))), X.Merge(X.Rank("E", None, ("x",)), X.Rank("H", None, ("x",))))
    for policy in ("always", "shared"):
        assert evaluate(G.push_selections(sel, policy), env) == evaluate(sel, env)
    assert G.push_selections(sel, "shared") == sel != G.push_selections(sel)


def test_views_and_compensation():
    m = X.Lit("m", frozenset({P}))
    env = {"m": {("q", 1, P): (0.9,), ("q", 2, P): (0.8,), ("q", 3, P): (0.7,)}}
    cat = G.ViewCatalog()
    keep = X.ObjPred("o", "o_id", ">=", 2)
    view = X.Best(2, P, B.MAX, X.Select(keep, m))
    cat.register("v", view, cut=0.8)  # the second best of the unselected measure
    name, how, cut = cat.match(X.Select(keep, X.Best(2, P, B.MAX, m)))
    rows = {k: b for k, b in evaluate(view, env).items() if b[0] >= cut}
    assert name == "v" and not how and rows == evaluate(X.Select(keep, X.Best(2, P, B.MAX, m)), env)
    assert cat.match(X.Select(X.TauPred("size", 1), view))[1] and cat.match(m) is None


def test_canonical_forms():
    a, b, c = (X.Rank(k, None, (k,)) for k in "ABC")
    assert X.equivalent(X.Merge(a, X.Merge(b, c)), X.Merge(X.Merge(c, b), a))
    assert X.equivalent(X.Join("union", a, b), X.Join("union", b, a)) and not X.equivalent(X.Join("difference", a, b), X.Join("difference", b, a))


def test_cost_example_and_strategies():
    est = estimate(X.Lit("m", frozenset()), Stats(literals={"m": CostEstimate({P: 2, R: 3}, 20, 2)}))
    assert (est.total_card, est.time, est.objects) == (5, 20, 2)
    assert q_error(3, 2) == 1.5
    s = Stats(sizes={"E": 1000, "I": 100})
    j = X.Join("union", X.Rank("E", None, ("E",)), X.Rank("I", 60, ("I",)))
    assert estimate(j, s).card == {("E", "I"): 60.0}
    assert estimate(X.Merge(X.Rank("E", 5, ("x",)), X.Rank("I", 9, ("x",))), s).card == {("x",): 14.0}
    r = X.Rank("E", None, ("E",))
    assert choose_selection_strategy(X.ObjPred("o", "c", "=", 1), r, s) == "P2"
    assert choose_selection_strategy(X.ObjPred("o", "c", "=", 1), X.Rank("E", 10, ("E",)), s) == "P3"


def test_prepared_and_explained(spark):
    from simspark.workloads import doc_engines

    p = PreparedQuery(X.q1())
    assert "R23" in p.plan.trace and "FilterJoin" in explain(p.plan)
    stored = Stats(sizes={"E": 10_000, "I": 10_000}, stored=frozenset("EI"))
    j = X.FilterJoin(X.Rank("E", None, ("E",)), X.Rank("I", None, ("I",)), B.AVG, n=5)
    assert estimate(j, stored).time < estimate(X.Join("union", j.left, j.right), stored).time < estimate(j, Stats(sizes=stored.sizes)).time
    rt = Runtime(spark, doc_engines(spark, SF))
    exact = Runtime(spark, doc_engines(spark, SF)).run(X.q1())
    assert recall_at(exact, p.run(rt)) == 1.0
    rt.release()


def test_search_finds_a_cheaper_plan():
    e = X.q1()
    s = Stats(sizes={"E": 10_000, "I": 10_000})
    assert optimize(e, "search", stats=s).cost.time < estimate(e, s).time


def test_singleton_functions_are_checked():
    j = X.Join("union", X.Rank("E", 5, ("E",)), X.Rank("I", 5, ("I",)))
    assert valid_singletons(X.Relation(B.HALF, ("E", "I"), j)) == ["half"]
    assert valid_singletons(X.Relation(B.HALF, ("E",), X.Subtract(X.Rank("E", 5, ("E",)), j))) == []


def test_top_n_edges(spark):
    df = spark.createDataFrame([("q", 2, 1.0), ("q", 1, 1.0), ("q", 3, 0.5)], "q_id string, o_id long, score double")
    assert [r["o_id"] for r in relational.top_n(df, 1, 3).collect()] == [1]
    assert relational.top_n(df, 0).count() == 0 and relational.top_n(df, 99).count() == 3 and relational.top_n(df, None) is df
    with pytest.raises(ValueError):
        relational.column_at(df, 4)


def test_plan_shapes(spark):
    from simspark.workloads import doc_engines, fractions, order_engines, w21

    e = order_engines(spark, SF)
    assert "TakeOrderedAndProject" in plan_of(fractions(e["P"], 10))
    pushed = plan_of(fractions(e["P"].over("o_orderdate > '1997-01-01'"), 10))
    assert "GreaterThan(o_orderdate" in pushed and "o_orderstatus" not in pushed.split("ReadSchema")[1].split("\n")[0]
    assert "WindowGroupLimit" in plan_of(w21(spark, SF))
    both = Runtime(spark, e).run(X.SharedScan(X.Rank("P", None, ("P",)), X.Rank("D", None, ("D",)))).df
    assert "Join" not in plan_of(both) and "Exchange" not in plan_of(both)
    joined = Runtime(spark, doc_engines(spark, SF)).run(X.Join("union", X.Rank("E", None, ("E",)), X.Rank("H", None, ("H",)))).df
    assert "Cartesian" not in plan_of(joined) and "Aggregate" not in plan_of(joined)


def test_paged_source_with_pushdown(spark):
    from simspark.sources.paged import PagedEngine

    spark.dataSource.register(PagedEngine)
    before = spark.conf.get("spark.sql.python.filterPushdown.enabled", "false")
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    try:
        o = {"path": f"{SF}/orders.parquet", "key": "o_orderkey", "score_column": "o_totalprice", "page_size": "50", "push": "true"}
        df = spark.read.format("paged_engine").options(**o).load().where("score >= 400000")
        real = spark.read.parquet(o["path"]).where("o_totalprice >= 400000").count()
        assert df.count() == real and df.rdd.getNumPartitions() == -(-real // 50)
    finally:
        spark.conf.set("spark.sql.python.filterPushdown.enabled", before)


def test_blocks_of_queries(spark):
    d = spark.createDataFrame([(k, k * 7 % 23) for k in range(40)], "o_id long, v long")
    queries = spark.createDataFrame([(str(k), k * 3 % 23) for k in range(17)], "q_id string, x long")

    def answer(block):
        near = d.join(block).select("q_id", "o_id", (-F.abs(F.col("v") - F.col("x"))).cast("double").alias("score"))
        return relational.top_n(near, 3, per="q_id")

    whole, parts = (sorted(map(tuple, relational.in_blocks(queries, answer, most).collect())) for most in (1000, 4))
    assert whole == parts and len(whole) == 17 * 3
    assert relational.in_blocks(queries.limit(0), answer).count() == 0


def test_batches_of_vectors(spark):
    """Block products give what the engines' own expression gives, for copies, near ties, odd vectors and several blocks."""
    from simspark.operators import batches

    rng = random.Random(5)
    vectors = [[rng.gauss(0, 1) for _ in range(8)] for _ in range(60)]
    vectors += [vectors[3]] * 12 + [[x * (1 + 1e-9 * k) for k, x in enumerate(vectors[4])]] * 2 + [None, vectors[0][:6], [None, *vectors[1][1:]]]
    d = spark.createDataFrame(list(enumerate(vectors)), "o_id long, e array<double>").repartition(3)
    queries = d.where("o_id % 5 = 0 OR o_id > 70").select(F.col("o_id").cast("string").alias("q_id"), F.col("e").alias("qe"))
    pairs = d.crossJoin(queries).select("q_id", "o_id", "e", "qe")

    def score(part):
        x, y = (F.slice(c, *part) for c in ("qe", "e"))
        return F.round(50.0 * (1.0 + S._dot(x, y) / (F.sqrt(S._dot(x, x)) * F.sqrt(S._dot(y, y)))), 6) / 100

    for parts in ((None,), ((1, 4), (5, 4))):
        own = [score(p or (1, 8)) for p in parts]
        value = lambda s: F.round(s[0] if len(s) == 1 else B.AVG.of_pair(*s), 9).alias("score")
        want = sorted(map(str, relational.top_n(pairs.select("q_id", "o_id", value(own)), 5, "score", "q_id").collect()))
        for bounded in (False, True)[: len(parts)]:
            for most in (1000, 4):
                found = batches.best_pairs(d, queries, 5, parts, bounded, most)
                found = found.select("q_id", "o_id", value([F.round(f"s{k + 1}", 6) / 100 for k in range(len(parts))]))
                assert sorted(map(str, relational.top_n(found, 5, "score", "q_id").collect())) == want, (parts, bounded, most)
    zero = spark.createDataFrame([(0, [0.0, 0.0]), (1, [1.0, 0.0]), (2, [0.0, 1.0])], "o_id long, e array<double>")
    got = batches.best_pairs(zero, zero.where("o_id = 1").select(F.lit("1").alias("q_id"), "e"), 1).collect()
    assert {r["o_id"] for r in got} >= {0} and all(str(r["s1"]) == "nan" for r in got if r["o_id"] == 0)
    assert batches.best_pairs(d, queries.limit(0), 5).count() == 0 and batches.best_pairs(d.limit(0), queries, 5).count() == 0


def test_batch_queries_score_in_blocks(spark):
    from simspark.workloads import w21, w21_join

    for df in (w21(spark, SF), w21_join(spark, SF), w21_join(spark, SF, False)):
        assert "MapInArrow" in plan_of(df) and "NestedLoop" not in plan_of(df) and "Cartesian" not in plan_of(df)


def test_range_join_of_equal_intervals(spark, tmp_path):
    """Every pair once for many equal intervals in short chunks, with null and repeated keys; rows meet as chunks only."""
    from simspark.surface import range_join

    a = [(k * 7 if k < 90 else 8,) for k in range(95)] + [(None,)]
    b = [(k if k < 150 else None, size) for k in range(153) for size in (k % 53, 20)] + [(200, None)]
    for name, rows, schema in (("supplier", a, "s_suppkey long"), ("part", b, "p_partkey long, p_size int")):
        spark.createDataFrame(rows, schema).write.parquet(f"{tmp_path}/{name}.parquet")
    want = sorted(str((s, p)) for (s,) in a for p, z in b if s is not None and z is not None and z - 2 <= s % 50 + 1 and s % 50 - 1 <= z + 2)
    for most in (3, 128):
        df = range_join(spark, str(tmp_path), most)
        assert sorted(str(tuple(r)) for r in df.collect()) == want
    assert "explode(p_partkeys" in plan_of(df)


def test_hand_measures(spark):
    """The operators on the fixed rows against SQL, and the worked estimate."""
    import duckdb

    from simspark import workloads as W

    m1, m2 = W.hand(spark, "m1"), W.hand(spark, "m2")
    for f, sql in W.BINARY.values():
        df = f(m1, m2).flat()
        rel = duckdb.sql(W._HAND + sql)
        assert rel.columns == df.columns and sorted(map(tuple, df.collect())) == sorted(rel.fetchall())
    assert sorted(map(tuple, relational.relationalise(m1, B.MIN, ("p",)).collect())) == [("1", 2, 0.8), ("1", 3, 0.2)]
    est = CostEstimate({("p",): 2.0, ("r",): 3.0}, 20.0, 2.0)
    got = estimate(X.Lit("m1", frozenset(est.card)), Stats(literals={"m1": est}))
    assert (got.total_card, got.time, got.objects) == (5.0, 20.0, 2.0)
    assert sorted(map(tuple, W.cost_example(m1, est).collect())) == [("p", 2.0, 2, 1.0), ("r", 3.0, 2, 1.5)]


@pytest.mark.parametrize("name", ["w11_union_join", "w11_intersection_join", "w11_difference_join", "w11_merge", "w11_subtract", "w12_relationalise", "w12_top_one", "w17_cost_example"])
def test_measures_of_a_given_table(spark, name):
    """The queries read events, and give what their SQL gives."""
    import duckdb

    from simspark import workloads as W

    df = W.QUERIES[name](spark, SF)
    con = duckdb.connect()
    con.execute(f"create view events as select * from '{SF}/events.parquet'")
    rel = con.execute(W.SQL[name])
    names = [d[0] for d in rel.description]
    flat = lambda row: tuple(round(v, 6) if isinstance(v, float) else v for v in row)
    assert "event" in "".join(df.inputFiles()) and sorted(df.columns) == sorted(names)
    assert sorted(flat(r) for r in df.select(*names).collect()) == sorted(flat(r) for r in rel.fetchall())


def test_optimizer_reads_views():
    cat, m, keep = G.ViewCatalog(), X.Lit("mx", frozenset(TAUS)), X.BagPred(B.MAX, ">=", 0.3)
    cat.register("all", m)
    e = X.Best(3, P, B.MAX, X.Select(keep, m))
    for mode in ("heuristic", "search"):
        plan = optimize(e, mode, views=cat)
        assert plan.trace[0] == "R28" and any(isinstance(x, X.View) for x in plan.expr.walk()), explain(plan)
        for seed in range(200):
            env = env_of(random.Random(seed))
            assert evaluate(plan.expr, env) == evaluate(e, env)
    assert "R28" not in optimize(X.Rank("other", None, P), views=cat).trace


def test_streams_read_tables_of_several_files(spark, tmp_path):
    from simspark.surface import QUERIES

    events = spark.read.parquet(f"{SF}/events.parquet")
    events.repartition(3).write.parquet(f"{tmp_path}/events.parquet")
    for name in ("stream_source", "stream_topn", "stream_merge"):
        whole, parts = (sorted(map(tuple, QUERIES[name](spark, d).collect())) for d in (SF, str(tmp_path)))
        assert whole == parts and whole, name
    assert QUERIES["stream_source"](spark, str(tmp_path)).count() == events.count()


def test_streams_go_on_after_a_restart(spark, tmp_path):
    """The second run has a new state object, the kept folder and checkpoint, and more files to read."""
    from simspark.streaming import streams

    events = spark.read.parquet(f"{SF}/events.parquet").select("event_id", "user_id", "value").withColumn("part", F.pmod("event_id", F.lit(3)))
    for part in (0, 1, 2):
        events.where(F.col("part") == part).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        keep = streams.RunningTop(spark, 3, "user_id", "event_id", "value", folder=f"{tmp_path}/state")
        streams.drain_batches(streams.source(spark, f"{tmp_path}/in"), keep, f"{tmp_path}/check")
        seen = events.where(F.col("part") <= part).select(F.col("user_id").cast("string").alias("q_id"), F.col("event_id").alias("o_id"), F.col("value").alias("score"))
        want = sorted(map(tuple, relational.top_n(seen, 3, "score", "q_id").collect()))
        assert sorted(map(tuple, keep.result().collect())) == want
    number = keep._done()[-1]
    keep(events.where(F.col("part") == 2), number)  # the last batch once more changes nothing
    assert sorted(map(tuple, keep.result().collect())) == want


def test_bucketed_tables_join_without_a_shuffle(spark):
    from simspark.surface import sink_bucketed

    assert "Exchange" not in plan_of(sink_bucketed(spark, SF))


@pytest.mark.parametrize("f", [B.IDENTITY, B.scale(3.0), B.PERCENT], ids=lambda f: f.name)
def test_early_joins_know_the_best_score(spark, f):
    """Floors follow the scores of a side, whatever its score map."""
    from simspark.workloads import order_engines

    rt, t = Runtime(spark, order_engines(spark, SF)), ("D", "P")
    join = X.Join("union", X.Rank("P", None, ("P",), f), X.Rank("D", None, ("D",), f))
    bound = 60 * f.plain([1.0])
    for g in (B.AVG, B.MIN, B.SUM):
        for e in (X.Select(X.BagPred(g, ">=", bound), join), X.Best(5, t, g, join)):
            early = optimize(e, "heuristic").expr
            assert any(isinstance(x, X.FilterJoin) for x in early.walk())
            found = as_dict(rt.run(early))
            assert found == as_dict(rt.run(e)) and found


def test_near_copies_against_all_pairs(spark):
    from simspark.surface import near_copies

    rng = random.Random(5)
    texts = [None, [], ["a"], ["a"], ["a", "b"]]
    for _ in range(12):
        base = [rng.choice("abcdefghij") + str(rng.randint(0, 30)) for _ in range(rng.randint(5, 120))]
        texts += [base, base]
        for _ in range(6):
            copy = list(base)
            for _ in range(rng.randint(1, 3)):
                copy[rng.choice([0, -1, rng.randrange(len(copy))])] = "new" + str(rng.randint(0, 9))
            texts.append(copy)
    ids = [None if k == 7 else 20 if k in (21, 22) else k for k in range(len(texts))]
    sets = [frozenset(tuple(t[i : i + 5]) for i in range(len(t) - 4)) if len(t) >= 5 else frozenset([tuple(t)]) for t in (x or [] for x in texts)]
    got = near_copies(spark.createDataFrame(list(zip(ids, texts)), "doc_id bigint, t array<string>").repartition(3)).collect()
    own = sorted(str(r["b_id"]) for r in got if r["a_class"] == r["b_class"])
    assert own == sorted(map(str, ids)) and len({r["a_class"] for r in got if r["a_class"] == r["b_class"]}) == len({*sets})
    rep = {x: min((i for i, y in zip(ids, sets) if x == y and i is not None), default=None) for x in sets}
    kinds = list(rep)
    want = [(*sorted((str(rep[x]), str(rep[y]))), round(len(x & y) / len(x | y), 6)) for k, x in enumerate(kinds) for y in kinds[:k] if 100 * len(x & y) >= 80 * len(x | y)]
    near = [(*sorted((str(r["a_id"]), str(r["b_id"]))), r["overlap"]) for r in got if r["a_class"] != r["b_class"]]
    assert sorted(near) == sorted(want) and len(want) > 20
