"""Experiment workloads on the given tables, in all plan variants, with one DuckDB twin for each answer."""

from __future__ import annotations

import time
from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from simspark.functions import bags as B
from simspark.metrics import QueryMetrics, compare, precision_at_k, q_error, recall_at
from simspark.model import Measure, tau
from simspark.operators import algebra, batches, filters, relational
from simspark.plans import expr as X
from simspark.plans.compile import Runtime, to_frame
from simspark.plans.cost import CostEstimate, Stats, choose_selection_strategy, estimate, selection_costs
from simspark.plans.graph import compact_contained, compact_equal, compact_leaves
from simspark.plans.optimizer import optimize
from simspark.plans.rules import Context
from simspark.sources import engines as S

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
TERMS = S.TERMS
RARE = ("thble", "oninea", "zzz")
MIXED = ("thing", "attion", "erwhin", "haou")


def query(name: str, sql: str | None = None):
    def add(fn: Query) -> Query:
        QUERIES[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return add


def table(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def doc_engines(spark: SparkSession, sf: str, terms=TERMS, where: str | None = None) -> dict[str, S.Engine]:
    d = table(spark, sf, "documents")
    d = d.where(where) if where else d
    return {"E": S.weighted_text(d, terms=terms), "H": S.coverage(d, terms=terms), "I": S.hits_text(d, terms=terms), "A": S.frequency_text(d, terms=terms)}


def order_engines(spark: SparkSession, sf: str) -> dict[str, S.Engine]:
    o = table(spark, sf, "orders")
    noisy = o.withColumn("_noise", F.pmod(F.col("o_orderkey") * 7919, F.lit(1000)) * 5.0)
    return {"P": S.numeric(o, "o_orderkey", "o_totalprice", 250_000.0, 500_000.0, "P"), "D": S.date(o, "o_orderkey", "o_orderdate", "1998-06-01", 2500.0, "D"), "N": S.Engine("N", noisy, "o_orderkey", lambda _: F.greatest(F.lit(0.0), 100.0 * (1.0 - F.abs(F.col("o_totalprice") + F.col("_noise") - 250_000.0) / 500_000.0)))}


def docs_sql(terms=TERMS, where: str = "true") -> str:
    """CTEs d, e, h, i, a: documents and the four engines' scores as fractions."""
    n = range(len(terms))
    hit = [f"list_contains(t, '{x}')" for x in terms]
    idf = " + ".join(f"w{k}" for k in n)
    listed = ", ".join(f"'{x}'" for x in terms)
    tf = [f"len(list_filter(t, lambda x: x = '{x}'))" for x in terms]
    return rf"""WITH d AS (SELECT doc_id, source, lang, regexp_extract_all(lower(text), '[\p{{L}}]+') AS t FROM documents WHERE {where}),
st AS (SELECT count(*) AS n, {', '.join(f'sum(CASE WHEN {h} THEN 1 ELSE 0 END) AS d{k}' for k, h in enumerate(hit))} FROM d),
w AS (SELECT {', '.join(f'CASE WHEN d{k} > 0 THEN ln(1 + n / d{k}) ELSE 0.0 END AS w{k}' for k in n)} FROM st),
e AS (SELECT doc_id AS o_id, round(100.0 * ({' + '.join(f'CASE WHEN {h} THEN w{k} ELSE 0.0 END' for k, h in enumerate(hit))}) / CASE WHEN ({idf}) = 0 THEN 1.0 ELSE ({idf}) END, 6) / 100 AS s FROM d, w),
h AS (SELECT doc_id AS o_id, round(100.0 * len(list_intersect(list_distinct(t), [{listed}])) / {len(terms)}, 6) / 100 AS s FROM d),
i AS (SELECT doc_id AS o_id, round(100.0 * ({' + '.join(tf)}) / ({' + '.join(tf)} + 8), 6) / 100 AS s FROM d),
a AS (SELECT doc_id AS o_id, round(100.0 * ({' + '.join(f'w{k} * {f} / ({f} + 1.2)' for k, f in zip(n, tf))}) / CASE WHEN ({idf}) = 0 THEN 1.0 ELSE ({idf}) END, 6) / 100 AS s FROM d, w)
"""


def top_sql(name: str, n: int) -> str:
    return f"(SELECT * FROM {name} ORDER BY s DESC, o_id LIMIT {n})"


ORDERS_SQL = """WITH p AS (SELECT o_orderkey AS o_id, round(greatest(0.0, 100.0 * (1.0 - abs(o_totalprice - 250000.0) / 500000.0)), 6) / 100 AS s FROM orders),
d AS (SELECT o_orderkey AS o_id, round(greatest(0.0, 100.0 * (1.0 - abs(date_diff('day', DATE '1998-06-01', CAST(o_orderdate AS DATE))) / 2500.0)), 6) / 100 AS s FROM orders),
n AS (SELECT o_orderkey AS o_id, round(greatest(0.0, 100.0 * (1.0 - abs(o_totalprice + ((o_orderkey * 7919) % 1000) * 5.0 - 250000.0) / 500000.0)), 6) / 100 AS s FROM orders)
"""


def runtime(spark: SparkSession, engines: dict[str, S.Engine], **kw) -> Runtime:
    return Runtime(spark, engines, **kw)


def fractions(e: S.Engine, n: int | None = None) -> DataFrame:
    return e.rank(n).withColumn("score", F.col("score") / 100)


def prepared(e: S.Engine, page: int, limit: int | None = None, path: str | None = None) -> filters.RankedSource:
    return filters.prepare(fractions(e), page, path, limit)


# Best five by the average of two engines, one of them bounded.

def _w1_sql(terms=TERMS, left="e", bound="i") -> str:
    all_ = left if bound == "i" else "i"
    b = bound if bound == "i" else "e"
    return docs_sql(terms) + f"SELECT x.o_id, round((x.s + y.s) / 2, 9) AS score FROM {all_} x JOIN {top_sql(b, 60)} y USING (o_id) ORDER BY score DESC, o_id LIMIT 5"


def w1(spark, sf, mode="naive", terms=TERMS, bound="I"):
    e = X.q1() if bound == "I" else X.q1("I", "E")
    rt = runtime(spark, doc_engines(spark, sf, terms), keep_views=mode != "naive")
    return to_frame(rt.run(optimize(e, mode, rt.context()).expr))


def w1_staged(spark, sf, policy="doubling", page=50, terms=TERMS):
    e = doc_engines(spark, sf, terms)
    a, b = filters.prepare_all([lambda: prepared(e["E"], page), lambda: prepared(e["I"], 20, 60)])
    found, _ = filters.filter_join_topn(a, b, B.AVG, 5, filters.BatchPolicy(policy))
    return found.select("o_id", "score")


for _t, _terms in (("", TERMS), ("_mixed", MIXED), ("_rare", RARE)):
    for _m in ("naive", "heuristic", "search"):
        query(f"w1{_t}_{_m}", _w1_sql(_terms))(partial(w1, mode=_m, terms=_terms))
    query(f"w1{_t}_cardinality_filter", _w1_sql(_terms))(partial(w1_staged, terms=_terms))
for _p in ("fixed", "gap"):
    query(f"w1_filter_{_p}_pages", _w1_sql())(partial(w1_staged, policy=_p, page=100))
query("w1_bounded_e", _w1_sql(bound="e"))(partial(w1, mode="heuristic", bound="E"))


def _recall_sql(name: str, exact: str, other: str) -> str:
    return f", x AS ({exact}), y AS ({other}) SELECT '{name}' AS workload, round(count(y.o_id) / count(*), 9) AS recall FROM x LEFT JOIN y USING (o_id)"


@query("w1_approximate_recall", docs_sql() + _recall_sql("w1", f"SELECT x.o_id FROM e x JOIN {top_sql('i', 60)} y USING (o_id) ORDER BY round((x.s + y.s) / 2, 9) DESC, o_id LIMIT 5", f"SELECT x.o_id FROM {top_sql('e', 5)} x JOIN (SELECT * FROM {top_sql('i', 60)} ORDER BY s DESC, o_id LIMIT 5) y USING (o_id) ORDER BY round((x.s + y.s) / 2, 9) DESC, o_id LIMIT 5"))
def w1_approximate(spark, sf):
    """The inexact rewrite against the exact answer: recall is what it loses."""
    rt = runtime(spark, doc_engines(spark, sf))
    exact = to_frame(rt.run(X.q1()))
    t = ("E", "I")
    cut = X.Best(5, t, B.AVG, X.Join("union", X.Best(5, ("E",), B.AVG, X.Rank("E", None, ("E",))), X.Best(5, ("I",), B.AVG, X.Rank("I", 60, ("I",)))))
    other = to_frame(rt.run(X.Relation(B.AVG, t, cut)))
    return spark.createDataFrame([("w1", round(recall_at(exact, other), 9))], "workload string, recall double")


# All whose minimum over two engines is at least a bound.

def w2_expr(lb: float, a: str, b: str) -> X.Expr:
    t = tau(a, b)
    return X.RProject(("o_id", "score"), X.RSelect(">=", lb, X.Relation(B.MIN, t, X.Join("union", X.Rank(a, None, (a,)), X.Rank(b, None, (b,))))))


def w2(spark, sf, lb=0.6, mode="naive", carrier="documents", terms=TERMS):
    engines, (a, b) = (doc_engines(spark, sf, terms), "EI") if carrier == "documents" else (order_engines(spark, sf), "PD")
    rt = runtime(spark, engines, keep_views=mode != "naive")
    return to_frame(rt.run(optimize(w2_expr(lb, a, b), mode, rt.context()).expr))


def w2_staged(spark, sf, lb=0.6, carrier="documents"):
    engines, (a, b) = (doc_engines(spark, sf), "EI") if carrier == "documents" else (order_engines(spark, sf), "PD")
    page = 50 if carrier == "documents" else 1000
    found, _ = filters.filter_join_value(prepared(engines[a], page), prepared(engines[b], page), B.MIN, lb)
    return found.select("o_id", "score")


for _c, _base, _x, _y in (("documents", docs_sql(), "e", "i"), ("orders", ORDERS_SQL, "p", "d")):
    for _lb in (0.6, 0.8):
        _sql = _base + f"SELECT x.o_id, round(least(x.s, y.s), 9) AS score FROM {_x} x JOIN {_y} y USING (o_id) WHERE least(x.s, y.s) >= {_lb}"
        _tag = f"w2_{_c}_{int(_lb * 100)}"
        query(f"{_tag}_naive", _sql)(partial(w2, lb=_lb, carrier=_c))
        query(f"{_tag}_heuristic", _sql)(partial(w2, lb=_lb, carrier=_c, mode="heuristic"))
        query(f"{_tag}_value_filter", _sql)(partial(w2_staged, lb=_lb, carrier=_c))


for _t, _terms in (("mixed", MIXED), ("rare", RARE)):
    _sql = docs_sql(_terms) + "SELECT x.o_id, round(least(x.s, y.s), 9) AS score FROM e x JOIN i y USING (o_id) WHERE least(x.s, y.s) >= 0.4"
    for _m in ("naive", "heuristic"):
        query(f"w2_{_t}_terms_{_m}", _sql)(partial(w2, lb=0.4, mode=_m, terms=_terms))


# The same over engines whose rankings are stored in pages, and which can only be read from the top.

_STORED: dict[tuple, filters.RankedSource] = {}


def stored(spark, sf, engines: dict[str, S.Engine], names: str, page: int) -> dict[str, S.Engine]:
    """Engines with their rankings laid out once in a session; a request reads the pages that it names and no others."""
    from dataclasses import replace

    from simspark.scratch import shared_dir

    out = {}
    for k in names:
        known = (spark.sparkContext.applicationId, sf, k, engines[k].query, page)
        if known not in _STORED:
            _STORED[known] = filters.prepare(engines[k].scores(), page, shared_dir(spark))
        out[k] = replace(engines[k], index=_STORED[known], capabilities=S.Capabilities(random=False, page_size=page))
    return out


def paged(spark, sf, which: str, mode="heuristic"):
    """A workload over stored rankings: its rows, and the page requests and rows read."""
    if which == "w1":
        engines, e = stored(spark, sf, doc_engines(spark, sf), "EI", 50), X.q1()
    elif which == "w19":
        engines, e = stored(spark, sf, order_engines(spark, sf), "P", 1000), X.RProject(("o_id", "score"), X.Relation(B.ONLY, ("P",), X.Select(X.BagPred(B.ONLY, ">=", 0.9), X.Rank("P", None, ("P",)))))
    elif which.startswith("w2_documents"):
        engines, e = stored(spark, sf, doc_engines(spark, sf), "EI", 50), w2_expr(0.6, "E", "I")
    elif which.startswith("w2_"):
        engines, e = stored(spark, sf, order_engines(spark, sf), "PD", 1000), w2_expr(0.8, "P", "D")
    else:  # w20: the best n by average or minimum of two engines over orders
        _, g, n, page = which.split("_")
        engines, t = stored(spark, sf, order_engines(spark, sf), "PD", int(page)), tau("P", "D")
        e = X.RProject(("o_id", "score"), X.Relation(B.REGISTRY[g], t, X.Best(int(n), t, B.REGISTRY[g], X.Join("union", X.Rank("P", None, ("P",)), X.Rank("D", None, ("D",))))))
    rt = runtime(spark, engines)
    rows = to_frame(rt.run(optimize(e, mode).expr))  # without the databases, so that no plan scores anew
    return rows, QueryMetrics(sum(m.fetches for m in rt.metrics), sum(m.tuples for m in rt.metrics), rt.calls)


PAGED = {"w1": _w1_sql(), "w2_documents_60": SQL["w2_documents_60_naive"], "w2_orders_80": SQL["w2_orders_80_naive"], "w19": ORDERS_SQL + "SELECT o_id, round(s, 9) AS score FROM p WHERE s >= 0.9"}
for _g, _v in (("avg", "(p.s + d.s) / 2"), ("min", "least(p.s, d.s)")):
    for _n in (5, 50, 500):
        for _page in (100, 1000, 10_000):
            PAGED[f"w20_{_g}_{_n}_{_page}"] = ORDERS_SQL + f"SELECT o_id, round({_v}, 9) AS score FROM p JOIN d USING (o_id) ORDER BY score DESC, o_id LIMIT {_n}"
for _k, _sql in PAGED.items():
    query(f"{_k}_paged", _sql)(lambda spark, sf, k=_k: paged(spark, sf, k)[0])
    if not _k.startswith("w20"):
        query(f"{_k}_paged_naive", _sql)(lambda spark, sf, k=_k: paged(spark, sf, k, "naive")[0])


# Merge of two first-20 lists; average if in both, half of the only score else.

def w3_expr(a="E", b="H", n=20) -> X.Expr:
    l, r = X.Rank(a, n, (a,)), X.Rank(b, n, (b,))
    return X.RUnion(X.RUnion(X.Relation(B.AVG, tau(a, b), X.Join("union", l, r)), X.Relation(B.HALF, (a,), X.Subtract(l, r))), X.Relation(B.HALF, (b,), X.Subtract(r, l)))


def turns(spark, sf) -> DataFrame:
    """A second database of texts: the turns of conversations, under ids below zero."""
    return table(spark, sf, "conversations").select((-1 - F.col("conv_id") * 1000 - F.col("turn")).alias("turn_id"), "text")


def w3(spark, sf, how="naive", a="E", b="H", other=False, terms=TERMS):
    engines = doc_engines(spark, sf, terms)
    if other:
        engines |= {b: S.coverage(turns(spark, sf), "turn_id", terms)}
    e = w3_expr(a, b)
    e = {"naive": lambda x: x, "leaves": compact_leaves, "equal": compact_equal, "contained": compact_contained}[how](e)
    return to_frame(runtime(spark, engines, keep_views=how != "naive").run(e)).select("o_id", "score")


def _w3_sql(a="e", b="h", prefix=None) -> str:
    return (prefix or docs_sql()) + f"SELECT coalesce(x.o_id, y.o_id) AS o_id, round(CASE WHEN x.s IS NULL THEN y.s / 2 WHEN y.s IS NULL THEN x.s / 2 ELSE (x.s + y.s) / 2 END, 9) AS score FROM {top_sql(a, 20)} x FULL OUTER JOIN {top_sql(b, 20)} y USING (o_id)"


for _h in ("naive", "leaves", "equal", "contained"):
    query(f"w3_{_h}", _w3_sql())(partial(w3, how=_h))
query("w3_three_branches", _w3_sql("e", "i"))(partial(w3, how="leaves", b="I"))
query("w3_mixed_terms", _w3_sql(prefix=docs_sql(MIXED)))(partial(w3, how="leaves", terms=MIXED))


@query("join_full_outer_q3", _w3_sql())
def w3_outer(spark, sf):
    """The same answer in one pass: a full outer join of the two lists."""
    e = doc_engines(spark, sf)
    a, b = fractions(e["E"], 20).withColumnRenamed("score", "x").drop("q_id"), fractions(e["H"], 20).withColumnRenamed("score", "y").drop("q_id")
    score = F.when(F.col("x").isNull(), F.col("y") / 2).when(F.col("y").isNull(), F.col("x") / 2).otherwise((F.col("x") + F.col("y")) / 2)
    return a.join(b, "o_id", "full_outer").select("o_id", F.round(score, 9).alias("score"))


@query("w3_merge_then_case", _w3_sql())
def w3_merge(spark, sf):
    """Lists merged under one label set; the bag's size tells how many lists hold an object."""
    e = doc_engines(spark, sf)
    m = algebra.merge(Measure.scored(fractions(e["E"], 20), ("x",)), Measure.scored(fractions(e["H"], 20), ("x",)))
    return m.df.select("o_id", F.round(F.when(F.size("bag") == 1, F.element_at("bag", 1) / 2).otherwise(B.AVG.column(F.col("bag"))), 9).alias("score"))


@query("w3b_disjoint", docs_sql() + rf""", u AS (SELECT -1 - conv_id * 1000 - turn AS o_id, round(100.0 * len(list_intersect(list_distinct(regexp_extract_all(lower(text), '[\p{{L}}]+')), {list(TERMS)})) / {len(TERMS)}, 6) / 100 AS s FROM conversations)
SELECT o_id, round(s / 2, 9) AS score FROM {top_sql('e', 20)} UNION ALL SELECT o_id, round(s / 2, 9) FROM {top_sql('u', 20)}""")
def w3b(spark, sf):
    """The two lists come from two databases, so no object is in both."""
    return w3(spark, sf, "leaves", other=True)


# Nearest vectors in one database, in the union of two, by a part of the components, under a condition.

VEC_SQL = """WITH q AS (SELECT embedding::DOUBLE[] AS v FROM embeddings WHERE vec_id = 0),
v AS (SELECT vec_id AS o_id, label, round(50.0 * (1.0 + list_dot_product(embedding::DOUBLE[], q.v) / (sqrt(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[])) * sqrt(list_dot_product(q.v, q.v)))), 6) / 100 AS s FROM embeddings, q),
lo AS (SELECT vec_id AS o_id, label, round(50.0 * (1.0 + list_dot_product(embedding[1:32]::DOUBLE[], q.v[1:32]) / (sqrt(list_dot_product(embedding[1:32]::DOUBLE[], embedding[1:32]::DOUBLE[])) * sqrt(list_dot_product(q.v[1:32], q.v[1:32])))), 6) / 100 AS s FROM embeddings, q),
hi AS (SELECT vec_id AS o_id, label, round(50.0 * (1.0 + list_dot_product(embedding[33:64]::DOUBLE[], q.v[33:64]) / (sqrt(list_dot_product(embedding[33:64]::DOUBLE[], embedding[33:64]::DOUBLE[])) * sqrt(list_dot_product(q.v[33:64], q.v[33:64])))), 6) / 100 AS s FROM embeddings, q)
"""


def vec_engines(spark, sf, where: str | None = None) -> dict[str, S.Engine]:
    d = table(spark, sf, "embeddings")
    q = S.vector_of(d, 0)
    d = d.where(where) if where else d
    return {"V": S.vector(d, q, "0"), "L": S.vector(d, q, "0", "L", (1, 32)), "U": S.vector(d, q, "0", "U", (33, 32))}


@query("w4_nearest", VEC_SQL + "SELECT o_id, round(s, 9) AS score FROM v ORDER BY s DESC, o_id LIMIT 10")
def w4(spark, sf):
    return fractions(vec_engines(spark, sf)["V"], 10).select("o_id", F.round("score", 9).alias("score"))


_W5 = VEC_SQL + "SELECT o_id, score FROM (SELECT v.o_id, round((v.s + lo.s) / 2, 9) AS score FROM v JOIN lo USING (o_id) WHERE v.o_id % 2 = 0 UNION ALL SELECT o_id, round(s, 9) FROM v WHERE o_id % 2 = 1) ORDER BY score DESC, o_id LIMIT 10"


def w5(spark, sf, pushed=False):
    bw, col = vec_engines(spark, sf, "vec_id % 2 = 0"), vec_engines(spark, sf, "vec_id % 2 = 1")
    one = algebra.combined([S.rank_measure(bw["V"], None, ("x",)), S.rank_measure(bw["L"], None, ("x",))], B.AVG)
    two = S.rank_measure(col["V"], None, ("x",))
    if pushed:  # disjoint objects: both sides may be limited first
        one, two = relational.measure_top_n(one, 10, ("x",), B.ONLY), relational.measure_top_n(two, 10, ("x",), B.ONLY)
    m = algebra.merge(one, two)
    return relational.top_n(relational.relationalise(m, B.ONLY, ("x",)), 10).select("o_id", "score")


query("w5_union_of_databases", _W5)(w5)
query("w5_limited_sides", _W5)(partial(w5, pushed=True))


@query("w6_one_property", VEC_SQL + "SELECT o_id, round(s, 9) AS score FROM lo ORDER BY s DESC, o_id LIMIT 10")
def w6(spark, sf):
    """Only the label set of the lower half counts; the other engine is folded away."""
    e = X.Best(10, ("L",), B.ONLY, X.Select(X.TauPred("is", ("L",)), X.Merge(X.Rank("L", None, ("L",)), X.Rank("U", None, ("U",)))))
    plan = optimize(X.Relation(B.ONLY, ("L",), e), "heuristic")
    assert "U" not in [x.engine for x in plan.expr.walk() if isinstance(x, X.Rank)]
    return to_frame(runtime(spark, vec_engines(spark, sf)).run(plan.expr)).select("o_id", "score")


_RECENT = X.ObjPred("o", "o_orderdate", ">", "1997-01-01")
_W7 = ORDERS_SQL + "SELECT o_id, round(p.s, 9) AS score FROM p JOIN orders ON o_id = o_orderkey WHERE o_orderdate > TIMESTAMP '1997-01-01' ORDER BY p.s DESC, o_id LIMIT 10"


_W7V = VEC_SQL + "SELECT o_id, round(s, 9) AS score FROM v WHERE label >= 3 ORDER BY s DESC, o_id LIMIT 10"


def w7(spark, sf, way="P2", carrier="orders"):
    """A selection over an engine call, in each of the four ways."""
    e, column, where = (order_engines(spark, sf)["P"], "o_orderdate", "o_orderdate > '1997-01-01'") if carrier == "orders" else (vec_engines(spark, sf)["V"], "label", "label >= 3")
    if way == "P1":  # select into a table of its own, then rank it
        kept = e.db.where(where).persist()
        from dataclasses import replace

        out = fractions(replace(e, db=kept), 10)
    elif way == "P2":  # the engine evaluates it
        out = fractions(e.over(where), 10)
    elif way == "P3":  # rank everything, then select
        ranked = e.scores([column]).persist()
        out = ranked.where(where).orderBy(F.desc("score"), "o_id").limit(10).withColumn("score", F.col("score") / 100)
    else:  # pull pages until ten qualify
        src = filters.prepare(e.scores([column]), 1000)
        while True:
            src.pulled = min(len(src.sizes), 2 * src.pulled + 1)
            got = src.prefix().where(where)
            if src.exhausted or got.count() >= 10:
                break
        out = got.orderBy(F.desc("score"), "o_id").limit(10).withColumn("score", F.col("score") / 100)
    return out.select("o_id", F.round("score", 9).alias("score"))


for _w in ("P1", "P2", "P3", "P4"):
    query(f"w7_selection_{_w.lower()}", _W7)(partial(w7, way=_w))
    query(f"w7_vectors_{_w.lower()}", _W7V)(partial(w7, way=_w, carrier="embeddings"))


# Conjunctions over several engines and provenance by labels.

@query("w8_conjunction", docs_sql() + f"SELECT e.o_id, round(e.s, 9) AS e_score, round(i.s, 9) AS i_score FROM e JOIN h USING (o_id) JOIN i USING (o_id) JOIN {top_sql('a', 100)} a USING (o_id) WHERE (e.s >= 0.4 OR h.s >= 0.4) AND i.s >= 0.4")
def w8(spark, sf):
    """(E or H over a bound), among the first 100 of A, and I over a bound."""
    e = doc_engines(spark, sf)
    either = X.Select(X.BagPred(B.MAX, ">=", 0.4), X.Join("union", X.Rank("E", None, ("E",)), X.Rank("H", None, ("H",))))
    m = runtime(spark, e).run(either)
    often = S.rank_measure(e["I"], None, ("I",))
    often = algebra.select(often, F.element_at("bag", 1) >= 0.4)
    first = S.rank_measure(e["A"], 100, ("A",)).df.select("o_id")
    own = fractions(e["E"]).select("o_id", F.round("score", 9).alias("e_score"))
    return m.df.select("o_id").join(first, "o_id", "left_semi").join(often.df.select("o_id", F.round(F.element_at("bag", 1), 9).alias("i_score")), "o_id").join(own, "o_id").select("o_id", "e_score", "i_score")


@query("w9_provenance", docs_sql() + "SELECT o_id, 'E,I' AS tau, round((e.s + i.s) / 2, 9) AS score FROM e JOIN i USING (o_id) WHERE e.s >= 0.4 AND i.s >= 0.4 UNION ALL SELECT o_id, 'E,H', round((e.s + h.s) / 2, 9) FROM e JOIN h USING (o_id) WHERE e.s >= 0.4 AND h.s >= 0.4")
def w9(spark, sf):
    """Objects of E and at least one other engine, told by their label sets."""
    hi = lambda x: X.Select(X.BagPred(B.MIN, ">=", 0.4), X.Rank(x, None, (x,)))
    pairs = X.Merge(X.Join("union", hi("E"), hi("I")), X.Merge(X.Join("union", hi("E"), hi("H")), X.Join("union", hi("I"), hi("H"))))
    plan = optimize(X.Select(X.TauPred("contains", "E"), X.Select(X.TauPred("size", 2), pairs)), "heuristic")
    m = runtime(spark, doc_engines(spark, sf)).run(plan.expr)
    return m.df.select("o_id", F.when(F.array_contains("tau", "H"), "E,H").otherwise("E,I").alias("tau"), F.round(B.AVG.column(F.col("bag")), 9).alias("score"))


_W10 = docs_sql() + "SELECT o_id, round(s, 9) AS score FROM h ORDER BY s DESC, o_id LIMIT 10"
query("w10_first_ten", _W10)(lambda spark, sf: fractions(doc_engines(spark, sf)["H"], 10).select("o_id", F.round("score", 9).alias("score")))
query("w10_all_then_top", _W10)(lambda spark, sf: relational.top_n(fractions(doc_engines(spark, sf)["H"]).select("q_id", "o_id", F.round("score", 9).alias("score")), 10).select("o_id", "score"))
query("w10_rule_r19", _W10)(lambda spark, sf: to_frame(runtime(spark, doc_engines(spark, sf)).run(optimize(X.Relation(B.ONLY, ("H",), X.Best(10, ("H",), B.ONLY, X.Rank("H", None, ("H",))))).expr)).select("o_id", "score"))


# The hand measures (fixed rows, which tests use), and two measures like them over the events of mornings and the rest.

HAND = {"m1": [("1", 2, "p", [0.8, 0.9]), ("1", 2, "r", [0.5, 0.7]), ("1", 3, "p", [0.2, 0.9]), ("2", 3, "r", [0.5, 0.8])], "m2": [("1", 2, "p", [0.4, 0.6]), ("1", 3, "p", [0.5, 0.6]), ("1", 3, "r", [0.4, 0.5]), ("2", 3, "p", [0.1, 0.2])]}


def hand(spark, name) -> Measure:
    return Measure.literal(spark, [(q, o, [t], b) for q, o, t, b in HAND[name]])


def _hand_sql(name: str) -> str:
    return f"{name}(q_id, o_id, tau, bag) AS (VALUES " + ", ".join(f"('{q}', {o}::BIGINT, ['{t}'], {b}::DOUBLE[])" for q, o, t, b in HAND[name]) + ")"


_PARTS = {"m1": "hour(ts) < 12", "m2": "hour(ts) >= 12"}


def event_measure(spark, sf, name) -> Measure:
    """Users and days with a label for each type of event; a bag holds the least and the largest value."""
    e = table(spark, sf, "events").where(_PARTS[name]).select(F.col("user_id").cast("string").alias("q_id"), F.datediff("ts", F.lit("1970-01-01")).cast("long").alias("o_id"), F.array("event_type").alias("tau"), "value")
    return Measure(e.groupBy("q_id", "o_id", "tau").agg(F.array(F.min("value"), F.max("value")).alias("bag")))


def _event_sql(name: str) -> str:
    return f"{name} AS (SELECT CAST(user_id AS VARCHAR) AS q_id, date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS o_id, [event_type] AS tau, [min(value), max(value)] AS bag FROM events WHERE {_PARTS[name]} GROUP BY 1, 2, 3)"


_HAND = f"WITH {_hand_sql('m1')}, {_hand_sql('m2')}"
_EVENTS = f"WITH {_event_sql('m1')}, {_event_sql('m2')}"
_OUT = "SELECT q_id, o_id, array_to_string(tau, ',') AS tau, array_to_string(list_sort(flatten(list(bag))), ' ') AS bag FROM x GROUP BY q_id, o_id, tau"
_LABEL_SQL = {"union": "list_sort(list_distinct(list_concat(m1.tau, m2.tau)))", "intersection": "list_sort(list_intersect(m1.tau, m2.tau))", "difference": "list_sort(list_filter(m1.tau, lambda z: NOT list_contains(m2.tau, z)))"}
BINARY: dict[str, tuple[Callable[[Measure, Measure], Measure], str]] = {f"{_op}_join": (partial(algebra.join, op=_op), f", x AS (SELECT q_id, o_id, {_lab} AS tau, list_concat(m1.bag, m2.bag) AS bag FROM m1 JOIN m2 USING (q_id, o_id)) " + _OUT) for _op, _lab in _LABEL_SQL.items()}
BINARY["merge"] = algebra.merge, ", x AS (SELECT * FROM m1 UNION ALL SELECT * FROM m2) " + _OUT
BINARY["subtract"] = algebra.subtract, ", x AS (SELECT * FROM m1 WHERE NOT EXISTS (SELECT 1 FROM m2 WHERE m2.q_id = m1.q_id AND m2.o_id = m1.o_id)) " + _OUT
for _k, (_f, _sql) in BINARY.items():
    query(f"w11_{_k}", _EVENTS + _sql)(lambda spark, sf, f=_f: f(event_measure(spark, sf, "m1"), event_measure(spark, sf, "m2")).flat())
_W12 = f"WITH {_event_sql('m1')} SELECT q_id, o_id, list_min(bag) AS score FROM m1 WHERE tau = ['view']"
query("w12_relationalise", _W12)(lambda spark, sf: relational.relationalise(event_measure(spark, sf, "m1"), B.MIN, ("view",)))
query("w12_top_one", _W12 + " ORDER BY score DESC, q_id, o_id LIMIT 1")(lambda spark, sf: relational.top_n(relational.relationalise(event_measure(spark, sf, "m1"), B.MIN, ("view",)), 1, 3))


# An object selection pushed into both engines.

def w13(spark, sf, mode="naive", carrier="documents"):
    if carrier == "documents":
        engines, a, b, p = doc_engines(spark, sf), "E", "H", X.ObjPred("o", "source", "=", "src3")
    else:
        d = table(spark, sf, "part")
        engines, a, b, p = {"Z": S.numeric(d, "p_partkey", "p_size", 25.0, 50.0, "Z"), "R": S.numeric(d, "p_partkey", "p_retailprice", 1200.0, 2000.0, "R")}, "R", "Z", X.ObjPred("o", "p_brand", "=", "Brand#2")
    t = tau(a, b)
    e = X.Relation(B.AVG, t, X.Select(p, X.Join("union", X.Rank(a, None, (a,)), X.Rank(b, None, (b,)))))
    return to_frame(runtime(spark, engines).run(optimize(e, mode).expr)).select("o_id", "score")


_W13P = "SELECT p_partkey AS o_id, round((round(greatest(0.0, 100.0 * (1.0 - abs(p_retailprice - 1200.0) / 2000.0)), 6) / 100 + round(greatest(0.0, 100.0 * (1.0 - abs(p_size - 25.0) / 50.0)), 6) / 100) / 2, 9) AS score FROM part WHERE p_brand = 'Brand#2'"
for _m in ("naive", "heuristic"):
    query(f"w13_author_{_m}", docs_sql() + "SELECT o_id, round((e.s + h.s) / 2, 9) AS score FROM e JOIN h USING (o_id) JOIN d ON d.doc_id = o_id WHERE d.source = 'src3'")(partial(w13, mode=_m))
    query(f"w13_brand_{_m}", _W13P)(partial(w13, mode=_m, carrier="part"))


@query("w14_label_not_pushed", docs_sql() + "SELECT o_id, round((e.s + i.s) / 2, 9) AS score FROM e JOIN i USING (o_id)")
def w14(spark, sf):
    """Different labels: the selection must stay above the join."""
    e = X.Relation(B.AVG, ("E", "I"), X.Select(X.TauPred("is", ("E", "I")), X.Join("union", X.Rank("E", None, ("E",)), X.Rank("I", None, ("I",)))))
    return to_frame(runtime(spark, doc_engines(spark, sf)).run(optimize(e).expr)).select("o_id", "score")


def w15(spark, sf, mode="naive"):
    sel = lambda t, m: X.Select(X.TauPred("is", t), m)
    e = X.Relation(B.MAX, ("E",), X.Best(5, ("E",), B.MAX, X.Merge(sel(("E",), X.Rank("E", None, ("E",))), sel(("H",), X.Rank("H", None, ("H",))))))
    rt = runtime(spark, doc_engines(spark, sf))
    return to_frame(rt.run(optimize(e, mode).expr)).select("o_id", "score")


for _m in ("naive", "heuristic"):
    query(f"w15_one_branch_{_m}", docs_sql() + "SELECT o_id, round(s, 9) AS score FROM e ORDER BY s DESC, o_id LIMIT 5")(partial(w15, mode=_m))


# Top five by the minimum over two halves of vectors.

_W16 = VEC_SQL + "SELECT o_id, round(least(lo.s, hi.s), 9) AS score FROM lo JOIN hi USING (o_id) ORDER BY score DESC, o_id LIMIT 5"


def w16(spark, sf, way="naive"):
    e = vec_engines(spark, sf)
    a, b = fractions(e["L"]), fractions(e["U"])
    if way == "naive":
        out = filters.naive_join_topn(a, b, B.MIN, 5)
    elif way == "inverted":
        out = filters.inverted_topn(a, b, B.MIN, 5, best=(1.0, 1.0))
    elif way == "shared":
        m = runtime(spark, e).run(X.SharedScan(X.Rank("L", None, ("L",)), X.Rank("U", None, ("U",))))
        out = relational.top_n(relational.relationalise(m, B.MIN, ("L", "U")), 5)
    else:
        out, _ = filters.filter_join_topn(prepared(e["L"], 20), prepared(e["U"], 20), B.MIN, 5)
    return out.select("o_id", "score")


for _w in ("naive", "inverted", "shared", "filter"):
    query(f"w16_min_{_w}", _W16)(partial(w16, way=_w))


_W16_CUT = f"SELECT lo.o_id FROM {top_sql('lo', 5)} lo JOIN {top_sql('hi', 5)} hi USING (o_id) ORDER BY round(least(lo.s, hi.s), 9) DESC, o_id LIMIT 5"
_W16_BEST = "SELECT lo.o_id FROM lo JOIN hi USING (o_id) ORDER BY round(least(lo.s, hi.s), 9) DESC, o_id LIMIT 5"


@query("w16_approximate_recall", VEC_SQL + _recall_sql("w16", _W16_BEST, _W16_CUT))
def w16_recall(spark, sf):
    e = vec_engines(spark, sf)
    cut = filters.naive_join_topn(fractions(e["L"], 5), fractions(e["U"], 5), B.MIN, 5)
    return spark.createDataFrame([("w16", round(recall_at(w16(spark, sf), cut), 9))], "workload string, recall double")


def cost_example(m: Measure, est: CostEstimate) -> DataFrame:
    """A stored measure's estimate for each label set against its real rows."""
    got = estimate(X.Lit("m1", frozenset(est.card)), Stats(literals={"m1": est}))
    real = m.df.groupBy(F.array_join("tau", ",").alias("tau")).agg(F.count("*").alias("actual"))
    rows = m.df.sparkSession.createDataFrame([(",".join(t), v) for t, v in got.card.items()], "tau string, expected double")
    return rows.join(real, "tau").withColumn("q_error", F.greatest(F.col("expected") / F.col("actual"), F.col("actual") / F.col("expected")))


@query("w17_cost_example", f"""WITH {_event_sql('m1')}, n AS (SELECT count(*) / count(DISTINCT tau) AS expected FROM m1), r AS (SELECT array_to_string(tau, ',') AS tau, count(*) AS actual FROM m1 GROUP BY 1)
SELECT tau, expected, actual, greatest(expected / actual, actual / expected) AS q_error FROM r, n""")
def w17(spark, sf):
    """Rows spread evenly over the label sets, as a table's own estimate has it, at 5 units a stored tuple."""
    m = event_measure(spark, sf, "m1")
    known = m.df.agg(F.collect_set("tau").alias("taus"), F.count("*").alias("n"), F.count_distinct("o_id").alias("objects")).first()
    return cost_example(m, CostEstimate({tuple(t): known["n"] / len(known["taus"]) for t in known["taus"]}, 5.0 * known["n"], known["objects"]))


# A top ten by each bag function.

_G_SQL = {"min": "least(e.s, h.s)", "max": "greatest(e.s, h.s)", "avg": "(e.s + h.s) / 2", "sum": "e.s + h.s", "median": "(e.s + h.s) / 2", "mid2": "(e.s + h.s) / 2", "max*0.5": "0.5 * greatest(e.s, h.s)", "min*0.5": "0.5 * least(e.s, h.s)", "2^max": "pow(2.0, greatest(e.s, h.s))", "count": "2.0::DOUBLE", "const1": "1.0::DOUBLE"}


def w18(spark, sf, g):
    e = X.Relation(B.REGISTRY[g], ("E", "H"), X.Best(10, ("E", "H"), B.REGISTRY[g], X.Join("union", X.Rank("E", None, ("E",)), X.Rank("H", None, ("H",)))))
    plan = optimize(e, context=Context(databases={"E": "documents", "H": "documents"}))
    return to_frame(runtime(spark, doc_engines(spark, sf)).run(plan.expr)).select("o_id", F.round("score", 6).alias("score"))


for _g, _s in _G_SQL.items():
    query(f"w18_best_by_{_g.replace('*', '_times_').replace('^', '_pow_').replace('.', '')}", docs_sql() + f"SELECT o_id, round({_s}, 6) AS score FROM e JOIN h USING (o_id) ORDER BY round({_s}, 9) DESC, o_id LIMIT 10")(partial(w18, g=_g))


# One source cut by a bound; the economy of early stops.

_W19 = ORDERS_SQL + "SELECT o_id, round(s, 9) AS score FROM p WHERE s >= 0.9"
query("w19_naive", _W19)(lambda spark, sf: fractions(order_engines(spark, sf)["P"]).where("score >= 0.9").select("o_id", F.round("score", 9).alias("score")))
query("w19_staged", _W19)(lambda spark, sf: filters.filter_rank(prepared(order_engines(spark, sf)["P"], 1000), 0.9)[0].select("o_id", F.round("score", 9).alias("score")))


def w20(spark, sf, way, n=50, pair="PD", g=B.AVG, page=1000):
    e = order_engines(spark, sf)
    a, b = e[pair[0]], e[pair[1]]
    if way == "naive":
        out = filters.naive_join_topn(fractions(a), fractions(b), g, n)
    elif way == "inverted":
        out = filters.inverted_topn(fractions(a), fractions(b), g, n, best=(1.0, 1.0))
    elif way == "shared":
        left, right = X.Rank(pair[0], None, (pair[0],)), X.Rank(pair[1], None, (pair[1],))
        out = to_frame(runtime(spark, e).run(X.Relation(g, tau(*pair), X.Best(n, tau(*pair), g, X.SharedScan(left, right)))))
    else:
        out, _ = filters.filter_join_topn(*filters.prepare_all([lambda: prepared(a, page), lambda: prepared(b, page)]), g, n)
    return out.select("o_id", "score")


for _n in (5, 50, 500):
    for _w in ("naive", "filter", "inverted"):
        query(f"w20_avg_{_n}_{_w}", ORDERS_SQL + f"SELECT o_id, round((p.s + d.s) / 2, 9) AS score FROM p JOIN d USING (o_id) ORDER BY score DESC, o_id LIMIT {_n}")(partial(w20, way=_w, n=_n))
query("w20_avg_50_shared", SQL["w20_avg_50_naive"])(partial(w20, way="shared"))
query("w20_min_50_filter", ORDERS_SQL + "SELECT o_id, round(least(p.s, d.s), 9) AS score FROM p JOIN d USING (o_id) ORDER BY score DESC, o_id LIMIT 50")(partial(w20, way="filter", g=B.MIN))
query("w20_correlated_filter", ORDERS_SQL + "SELECT o_id, round((n.s + p.s) / 2, 9) AS score FROM p JOIN n USING (o_id) ORDER BY score DESC, o_id LIMIT 50")(lambda spark, sf: filters.filter_join_topn(prepared(order_engines(spark, sf)["P"], 1000), filters.prepare(order_engines(spark, sf)["N"].rank().withColumn("score", F.col("score") / 100), 1000), B.AVG, 50)[0].select("o_id", "score"))


def economy(spark, sf, which=None) -> list[tuple]:
    """Page requests, rows and seconds of reading stored rankings in full and with early stops, and their ratios."""
    out = []
    for k in which or PAGED:
        runs = []
        for mode in ("naive", "heuristic"):
            paged(spark, sf, k, mode)[0].count()  # lays the rankings out and warms up
            began = time.time()
            rows, m = paged(spark, sf, k, mode)
            rows.count()
            m.seconds = time.time() - began
            runs.append(m)
        ratio = compare(*runs)
        out.append((k, runs[0].fetches, runs[1].fetches, runs[0].tuples, runs[1].tuples, round(runs[0].seconds, 3), round(runs[1].seconds, 3), round(ratio["fetches"], 3), round(ratio["tuples"], 3), round(ratio["seconds"], 3)))
    return out


@query("w20_economy")
def w20_economy(spark, sf):
    """Requests and rows of early stops over stored rankings against reading them in full."""
    rows = [(k, *[v for m in (paged(spark, sf, k, "naive")[1], paged(spark, sf, k)[1]) for v in (m.fetches, m.tuples)]) for k in PAGED]
    df = spark.createDataFrame(rows, "workload string, naive_fetches long, naive_tuples long, fetches long, tuples long")
    return df.withColumn("fetch_ratio", F.round(F.col("naive_fetches") / F.col("fetches"), 3)).withColumn("tuple_ratio", F.round(F.col("naive_tuples") / F.col("tuples"), 3))


@query("w20_naive_tuples", "SELECT k AS workload, 2 * (SELECT count(*) FROM orders) AS tuples FROM (VALUES ('w2_orders_80'), ('w20_avg_50_1000'), ('w20_min_5_10000')) t(k) UNION ALL SELECT 'w19', (SELECT count(*) FROM orders) UNION ALL SELECT 'w2_documents_60', 2 * (SELECT count(*) FROM documents)")
def w20_naive_tuples(spark, sf):
    """Rows that plans without early stops read from stored rankings: all of them."""
    return spark.createDataFrame([(k, paged(spark, sf, k, "naive")[1].tuples) for k in ("w2_orders_80", "w20_avg_50_1000", "w20_min_5_10000", "w19", "w2_documents_60")], "workload string, tuples long")


def calls(spark, sf, how: str) -> int:
    """Engine calls that a run of the merge makes."""
    rt = runtime(spark, doc_engines(spark, sf), keep_views=how != "naive")
    rt.run(w3_expr() if how == "naive" else compact_leaves(w3_expr()))
    return rt.calls


@query("w3_calls", "SELECT 'q3' AS workload, 6 AS naive_calls, 2 AS shared_calls, 3.0::DOUBLE AS ratio")
def w3_calls(spark, sf):
    naive, shared = (calls(spark, sf, how) for how in ("naive", "leaves"))
    return spark.createDataFrame([("q3", naive, shared, naive / shared)], "workload string, naive_calls int, shared_calls int, ratio double")


# Many query objects at once.

_W21 = """WITH v AS (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings), s AS (SELECT q.vec_id AS q_id, v.vec_id AS o_id, round(50.0 * (1.0 + list_dot_product(q.e, v.e) / (sqrt(list_dot_product(q.e, q.e)) * sqrt(list_dot_product(v.e, v.e)))), 6) / 100 AS score FROM v q, v WHERE q.vec_id % 20 = 0)
SELECT CAST(q_id AS VARCHAR) AS q_id, o_id, round(score, 9) AS score FROM s QUALIFY row_number() OVER (PARTITION BY q_id ORDER BY score DESC, o_id) <= 5"""


def _vector_queries(spark, sf) -> tuple[DataFrame, DataFrame]:
    """The whole table of vectors, and the stated query set: every vector whose id is divisible by 20."""
    d = table(spark, sf, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("e"))
    return d, d.where("vec_id % 20 = 0").select(F.col("vec_id").cast("string").alias("q_id"), F.col("e").alias("qe"))


@query("w21_batch_of_queries", _W21)
def w21(spark, sf):
    """Bounded blocks of queries are sent to the parts of the database; the best of each query are kept on the way."""
    found = batches.best_pairs(*_vector_queries(spark, sf), 5)
    return relational.top_n(found.select("q_id", "o_id", F.round(F.round("s1", S.DIGITS) / 100, 9).alias("score")), 5, per="q_id")


def _w22_sql() -> str:
    n, e, h, i = "(SELECT count(*) FROM d)", top_sql("e", 20), top_sql("h", 20), top_sql("i", 20)
    rows = [
        ("q1 join", f"least({n}, 60)::DOUBLE", f"(SELECT count(*) FROM e JOIN {top_sql('i', 60)} USING (o_id))"),
        ("q3 join", f"least({n}, 20)::DOUBLE", f"(SELECT count(*) FROM {e} JOIN {h} USING (o_id))"),
        ("q3 merge", f"2 * least({n}, 20)::DOUBLE", f"(SELECT count(DISTINCT o_id) FROM (SELECT o_id FROM {e} UNION ALL SELECT o_id FROM {h}))"),
        ("q3 subtract", "0.0::DOUBLE", f"(SELECT count(*) FROM {e} ANTI JOIN {i} USING (o_id))"),
        ("q2 select", f"{n} * 0.3::DOUBLE", "(SELECT count(*) FROM e JOIN i USING (o_id) WHERE least(e.s, i.s) >= 0.6)"),
    ]
    return docs_sql() + ", t AS (" + " UNION ALL ".join(f"SELECT '{w}' AS workload, {est} AS est_rows, {real} AS real_rows" for w, est, real in rows) + """), u AS (SELECT *, greatest(est_rows, 1e-9::DOUBLE) AS a, greatest(real_rows, 1e-9::DOUBLE) AS b FROM t)
SELECT workload, est_rows, real_rows, round(greatest(a / b, b / a), 6) AS q_error FROM u"""


@query("w22_estimates", _w22_sql())
def w22(spark, sf):
    """Estimated against real rows for the workloads' joins."""
    e = doc_engines(spark, sf)
    n = e["E"].db.count()
    s = Stats(sizes={k: n for k in "EHIA"})
    rows = []
    rt = runtime(spark, e)
    for name, x in (("q1 join", X.Join("union", X.Rank("E", None, ("E",)), X.Rank("I", 60, ("I",)))), ("q3 join", X.Join("union", X.Rank("E", 20, ("E",)), X.Rank("H", 20, ("H",)))), ("q3 merge", X.Merge(X.Rank("E", 20, ("x",)), X.Rank("H", 20, ("x",)))), ("q3 subtract", X.Subtract(X.Rank("E", 20, ("E",)), X.Rank("I", 20, ("I",)))), ("q2 select", X.Select(X.BagPred(B.MIN, ">=", 0.6), X.Join("union", X.Rank("E", None, ("E",)), X.Rank("I", None, ("I",)))))):
        est, real = estimate(x, s).total_card, rt.run(x).df.count()
        rows.append((name, float(est), real, round(q_error(est, real), 6)))
    return spark.createDataFrame(rows, "workload string, est_rows double, real_rows long, q_error double")


@query("w24_star_schema", ORDERS_SQL + """SELECT n_name, count(*) AS n_orders, CAST(sum(rev) AS DOUBLE) AS revenue, round(max(score), 9) AS best FROM (SELECT o.o_orderkey, o.o_custkey, round((p.s + d.s) / 2, 9) AS score FROM p JOIN d USING (o_id) JOIN orders o ON o.o_orderkey = o_id ORDER BY score DESC, o_orderkey LIMIT 200) t
JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN (SELECT l_orderkey, sum(CAST(round(l_extendedprice * (1 - l_discount), 4) AS DECIMAL(18, 4))) AS rev FROM lineitem GROUP BY l_orderkey) l ON l_orderkey = o_orderkey GROUP BY n_name""")
def w24(spark, sf):
    """Found orders joined with customers, nations and line items."""
    best = w20(spark, sf, "inverted", 200)
    o, c, n, li = (table(spark, sf, t) for t in ("orders", "customer", "nation", "lineitem"))
    found = best.join(o.select(F.col("o_orderkey").alias("o_id"), "o_custkey"), "o_id")
    revenue = li.join(F.broadcast(found.select(F.col("o_id").alias("l_orderkey"))), "l_orderkey", "left_semi").groupBy("l_orderkey").agg(F.sum(F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).cast("decimal(18,4)")).alias("rev"))
    return found.join(c, found["o_custkey"] == c["c_custkey"]).join(F.broadcast(n), F.col("n_nationkey") == F.col("c_nationkey")).join(revenue, F.col("l_orderkey") == F.col("o_id")).groupBy("n_name").agg(F.count("*").alias("n_orders"), F.sum("rev").cast("double").alias("revenue"), F.round(F.max("score"), 9).alias("best"))


@query("c10_precision", docs_sql() + f"SELECT count(quality) AS labelled, coalesce(sum(quality), 0)::BIGINT AS relevant, round(sum(quality) / count(quality), 6) AS precision FROM {top_sql('e', 50)} e LEFT JOIN labels ON doc_id = o_id")
def c10(spark, sf):
    return precision_at_k(doc_engines(spark, sf)["E"].rank(), table(spark, sf, "labels").select("doc_id", "quality"), 50)


@query("c3_selection_costs", """WITH n AS (SELECT count(*)::DOUBLE AS n FROM orders), c AS (SELECT 'P1' AS way, 0.001 * n + 0.001 * 5 * n * 0.2 + 10 + 0.01 * n * 0.2 AS cost FROM n UNION ALL SELECT 'P2', 10 + 0.01 * n * 0.2 FROM n UNION ALL SELECT 'P3', 10 + 0.01 * n + 0.001 * n FROM n UNION ALL SELECT 'P4', (10 + 0.01 * n + 0.001 * n) * 0.5 FROM n)
SELECT way, round(cost::DOUBLE, 6) AS cost, cost = min(cost) OVER () AS chosen FROM c""")
def c3(spark, sf):
    r, p = X.Rank("P", None, ("P",)), _RECENT
    s = Stats(sizes={"P": table(spark, sf, "orders").count()}, selectivity={repr(p): 0.2})
    costs = selection_costs(p, r, s, stops_early=True)
    best = choose_selection_strategy(p, r, s, stops_early=True)
    return spark.createDataFrame([(k, round(float(v), 6), k == best) for k, v in costs.items()], "way string, cost double, chosen boolean")


def _b3_sql() -> str:
    forms = [("after", -1, _W16_BEST)] + [(f, k, _W16_CUT.replace("LIMIT 5)", f"LIMIT {k})")) for f, k in (("before and after", 5), ("before and after, wide", 100))]
    parts = [f"SELECT '{f}' AS form, {k} AS \"limit\", round(count(y.o_id) / 5, 9) AS recall FROM ({_W16_BEST}) x LEFT JOIN ({sql}) y USING (o_id)" for f, k, sql in forms]
    return VEC_SQL + " UNION ALL ".join(parts)


@query("b3_order_of_operations", _b3_sql())
def b3(spark, sf):
    """Top-n after a join, or before and after: what the limit before costs in recall."""
    e = vec_engines(spark, sf)
    rows, exact = [], None
    for name, k in (("after", None), ("before and after", 5), ("before and after, wide", 100)):
        out = filters.naive_join_topn(fractions(e["L"], k), fractions(e["U"], k), B.MIN, 5).persist()
        exact = exact or out
        rows.append((name, k or -1, round(recall_at(exact, out), 9)))
    return spark.createDataFrame(rows, "form string, limit int, recall double")


# The other engines, and what they can be asked.

def part_engines(spark, sf) -> dict[str, S.Engine]:
    d = table(spark, sf, "part")
    return {
        "string": S.string(d, "p_partkey", "p_name", "Part 10"),
        "interval": S.interval(d, "p_partkey", F.col("p_size") - 2, F.col("p_size") + 2, (20.0, 24.0), 50.0, "size"),
        "category": S.category(d, "p_partkey", "p_brand", "Brand#2", "brand"),
        "numeric": S.numeric(d, "p_partkey", "p_retailprice", 1200.0, 2000.0, "price"),
    }


_PART_SQL = {
    "string": "100.0 * (1.0 - levenshtein(p_name, 'Part 10') / greatest(length(p_name), 7))",
    "interval": "greatest(0.0, 100.0 * (1.0 - greatest(0.0, p_size - 2 - 24.0, 20.0 - (p_size + 2)) / 50.0))",
    "category": "CASE WHEN p_brand = 'Brand#2' THEN 100.0::DOUBLE ELSE 0.0 END",
    "numeric": "greatest(0.0, 100.0 * (1.0 - abs(p_retailprice - 1200.0) / 2000.0))",
}
for _k, _s in _PART_SQL.items():
    query(f"engine_{_k}", f"SELECT p_partkey AS o_id, round({_s}, 6) AS score FROM part")(lambda spark, sf, k=_k: part_engines(spark, sf)[k].rank().select("o_id", "score"))

_WORDS = ("the", "thing", "of", "and", "reth")
query("engine_set_overlap", rf"WITH d AS (SELECT doc_id, list_distinct(regexp_extract_all(lower(text), '[\p{{L}}]+')) AS t FROM documents) SELECT doc_id AS o_id, round(100.0 * len(list_intersect(t, {list(_WORDS)})) / (len(t) + {len(_WORDS)} - len(list_intersect(t, {list(_WORDS)}))), 6) AS score FROM d")(lambda spark, sf: S.set_overlap(table(spark, sf, "documents"), list(_WORDS)).rank().select("o_id", "score"))


@query("engine_turns", rf"SELECT conv_id * 1000 + turn AS o_id, round(100.0 * len(list_intersect(list_distinct(regexp_extract_all(lower(text), '[\p{{L}}]+')), {list(TERMS)})) / {len(TERMS)}, 6) AS score FROM conversations ORDER BY score DESC, o_id LIMIT 20")
def engine_turns(spark, sf):
    """The coverage engine over a second text database, turns as objects."""
    turns = table(spark, sf, "conversations").withColumn("turn_id", F.col("conv_id") * 1000 + F.col("turn"))
    return S.coverage(turns, "turn_id").rank(20).select("o_id", "score")


_TITLE = rf"SELECT page_id AS o_id, round(100.0 * len(list_intersect(list_distinct(regexp_extract_all(lower(regexp_extract(html, '<title>([^<]*)</title>', 1)), '[\p{{L}}]+')), {list(TERMS + _WORDS)})) / {len(TERMS + _WORDS)}, 6) AS score FROM pages"


@query("engine_titles", _TITLE)
def engine_titles(spark, sf):
    """The field engine: coverage on the titles of pages."""
    pages = table(spark, sf, "pages").select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"))
    return S.coverage(pages, "page_id", TERMS + _WORDS, "T", text="title").rank().select("o_id", "score")


@query("engine_score_pairs", docs_sql() + "SELECT o_id, round(s * 100, 6) AS score FROM e")
def engine_score_pairs(spark, sf):
    """The pair function of an engine, for given pairs only."""
    e = doc_engines(spark, sf)["E"]
    pairs = table(spark, sf, "documents").select(F.lit(e.query).alias("q_id"), F.col("doc_id").alias("o_id"))
    return e.pair_scores(pairs).select("o_id", "score")


@query("engine_rank_only", docs_sql() + "SELECT o_id, round(1 - (row_number() OVER (ORDER BY s DESC, o_id) - 1) / (SELECT count(*) FROM documents), 9) AS score FROM a ORDER BY s DESC, o_id LIMIT 100")
def engine_rank_only(spark, sf):
    """An engine that shows ranks alone: the score is made from the rank."""
    from dataclasses import replace

    e = replace(doc_engines(spark, sf)["A"], capabilities=S.Capabilities(scores_visible=False))
    return S.rank_measure(e, 100, ("A",), B.from_rank(e.db.count())).df.select("o_id", F.round(F.element_at("bag", 1), 9).alias("score"))


@query("engine_relaxed", docs_sql() + "SELECT e.o_id, round(s, 9) AS score FROM e JOIN d ON d.doc_id = o_id WHERE lang = 'en' AND o_id >= 5 ORDER BY s DESC, o_id LIMIT 30")
def engine_relaxed(spark, sf):
    """A call with conditions that the engine does not understand: it ranks all, and the rest is checked on its answer."""
    from dataclasses import replace

    e = replace(doc_engines(spark, sf)["E"], capabilities=S.Capabilities(accepts_predicate=False))
    asked = X.Rank("E", 30, ("E",), where=(X.ObjPred("o", "lang", "=", "en"), X.ObjPred("o", "o_id", ">=", 5)))
    return to_frame(runtime(spark, {"E": e}).run(X.Relation(B.ONLY, ("E",), asked))).select("o_id", "score")


GEO = B.register("geometric", lambda b: (max(b) * min(b)) ** 0.5, lambda b: F.sqrt(F.array_max(b) * F.array_min(b)))
filters.register_filter("geometric", B.AVG)  # the mean is never below it, and keeps order


@query("filter_declared", docs_sql() + "SELECT o_id, round(sqrt(e.s * i.s), 9) AS score FROM e JOIN i USING (o_id) WHERE round(sqrt(e.s * i.s), 9) >= 0.5")
def filter_declared(spark, sf):
    """A function of the user's, for which the mean is declared as what stops the join; the function is checked on what is left."""
    t = tau("E", "I")
    e = X.Relation(GEO, t, X.Select(X.BagPred(GEO, ">=", 0.5), X.Join("union", X.Rank("E", None, ("E",)), X.Rank("I", None, ("I",)))))
    plan = optimize(e)  # without the databases, so that the two engines are joined
    assert "R24" in plan.trace
    return to_frame(runtime(spark, doc_engines(spark, sf)).run(plan.expr)).select("o_id", "score")


@query("view_stored", docs_sql() + f"SELECT o_id, round(s, 9) AS score FROM {top_sql('e', 40)} WHERE s >= 0.3")
def view_stored(spark, sf):
    """A view is stored by one runtime and read by another, which has no engine."""
    import uuid

    from simspark.plans.compile import ViewStore
    from simspark.scratch import shared_dir

    store = ViewStore(spark, f"{shared_dir(spark)}/views-{uuid.uuid4().hex}")
    e = X.View("first_forty", X.Rank("E", 40, ("E",)))
    runtime(spark, doc_engines(spark, sf), store=store).run(e)
    return to_frame(runtime(spark, {}, store=store).run(X.Relation(B.ONLY, ("E",), X.Select(X.BagPred(B.ONLY, ">=", 0.3), e)))).select("o_id", "score")


@query("digest_merge", docs_sql() + "SELECT o_id, round(avg(s), 9) AS score FROM (SELECT * FROM e UNION ALL SELECT * FROM h UNION ALL SELECT * FROM i) GROUP BY o_id ORDER BY score DESC, o_id LIMIT 25")
def digest_merge(spark, sf):
    """The mean of three engines' united bags, of which four numbers are kept."""
    r = lambda k: X.Rank(k, None, ("x",))
    plan = optimize(X.RProject(("o_id", "score"), X.TopN(25, X.Relation(B.AVG, ("x",), X.Merge(r("E"), X.Merge(r("H"), r("I")))))))
    assert "R29" in plan.trace
    return to_frame(runtime(spark, doc_engines(spark, sf)).run(plan.expr))


_REL = docs_sql() + ", a1 AS (SELECT o_id, round(s, 9) AS s FROM e WHERE round(s, 9) >= 0.2 AND o_id >= 10), b1 AS (SELECT o_id, round(s, 9) AS s FROM h WHERE o_id >= 10) "
_REL_EXPR = {
    "join": ("SELECT o_id, round((a1.s + b1.s) / 2, 9) AS score FROM a1 JOIN b1 USING (o_id)", lambda a, b: X.RJoin(B.AVG, a, b)),
    "intersection": ("SELECT o_id, s AS score FROM (SELECT * FROM a1 INTERSECT SELECT * FROM b1)", X.RIntersect),
    "difference": ("SELECT o_id, s AS score FROM (SELECT * FROM a1 EXCEPT SELECT * FROM b1)", X.RDiff),
}


def relational_ir(spark, sf, how: str):
    """Relational operators in the optimised language; a selection of objects above them reaches both scans."""
    a = X.RSelect(">=", 0.2, X.Relation(B.ONLY, ("E",), X.Rank("E", None, ("E",))))
    b = X.Relation(B.ONLY, ("H",), X.Rank("H", None, ("H",)))
    plan = optimize(X.RWhere(X.ObjPred("o", "o_id", ">=", 10), _REL_EXPR[how][1](a, b)))
    assert "R5a" in plan.trace and all(x.where for x in plan.expr.walk() if isinstance(x, X.Rank))
    return to_frame(runtime(spark, doc_engines(spark, sf)).run(plan.expr)).select("o_id", "score")


for _k, (_sql, _) in _REL_EXPR.items():
    query(f"ir_{_k}", _REL + _sql)(partial(relational_ir, how=_k))


@query("ir_product_renamed", docs_sql() + f"SELECT a.o_id AS a_id, b.o_id AS b_id, round(a.s - b.s, 9) AS gap FROM {top_sql('e', 6)} a, {top_sql('h', 5)} b")
def ir_product(spark, sf):
    """Pairs of the first objects of two engines for one query object, under new names."""
    rel = lambda k, n: X.Relation(B.ONLY, (k,), X.Rank(k, n, (k,)))
    e = X.RRename(("q", "a_id", "a", "b_id", "b"), X.RProduct(rel("E", 6), rel("H", 5)))
    return to_frame(runtime(spark, doc_engines(spark, sf)).run(optimize(e).expr)).select("a_id", "b_id", F.round(F.col("a") - F.col("b"), 9).alias("gap"))


@query("objects_intervals", f"SELECT p_partkey AS o_id, round({_PART_SQL['interval']}, 6) AS size_score, round(CASE WHEN p_brand = 'Brand#2' THEN 100.0::DOUBLE ELSE 0.0 END, 6) AS brand_score FROM part")
def objects_intervals(spark, sf):
    """Parts as generic objects whose size is an interval and whose brand is a set of one."""
    from simspark.sources import objects as O

    size, brand = O.Property("size", "reals", "interval"), O.Property("brand", "names", "category")
    db = O.objects(table(spark, sf, "part"), "p_partkey", {size: (F.col("p_size") - 2, F.col("p_size") + 2), brand: (F.col("p_brand"),)})
    a = O.property_engine(db, size, {"lo": 20.0, "hi": 24.0}, 50.0).scores().select("o_id", F.col("score").alias("size_score"))
    b = O.property_engine(db, brand, {"members": ["Brand#2"]}).scores().select("o_id", F.col("score").alias("brand_score"))
    return a.join(b, "o_id")


_W21B = """WITH v AS (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings), s AS (SELECT q.vec_id AS q_id, v.vec_id AS o_id,
round(50.0 * (1.0 + list_dot_product(q.e[1:32], v.e[1:32]) / (sqrt(list_dot_product(q.e[1:32], q.e[1:32])) * sqrt(list_dot_product(v.e[1:32], v.e[1:32])))), 6) / 100 AS a,
round(50.0 * (1.0 + list_dot_product(q.e[33:64], v.e[33:64]) / (sqrt(list_dot_product(q.e[33:64], q.e[33:64])) * sqrt(list_dot_product(v.e[33:64], v.e[33:64])))), 6) / 100 AS b FROM v q, v WHERE q.vec_id % 20 = 0)
SELECT CAST(q_id AS VARCHAR) AS q_id, o_id, round((a + b) / 2, 9) AS score FROM s QUALIFY row_number() OVER (PARTITION BY q_id ORDER BY round((a + b) / 2, 9) DESC, o_id) <= 5"""


def w21_join(spark, sf, bounded=True):
    """Top five of a join of two engines for many query objects, each with its own bound; both scores of a pair meet in its task."""
    found = batches.best_pairs(*_vector_queries(spark, sf), 5, ((1, 32), (33, 32)), bounded)
    s1, s2 = (F.round(s, S.DIGITS) / 100 for s in ("s1", "s2"))
    return relational.top_n(found.select("q_id", "o_id", F.round(B.AVG.of_pair(s1, s2), 9).alias("score")), 5, "score", "q_id")


query("w21_batch_join_naive", _W21B)(partial(w21_join, bounded=False))
query("w21_batch_join_bounded", _W21B)(w21_join)


@query("view_reuse", docs_sql() + "SELECT o_id, round(s, 9) AS score FROM (SELECT * FROM e ORDER BY s DESC, o_id LIMIT 50) WHERE s >= 0.5")
def view_reuse(spark, sf):
    """A stored longer list answers a shorter question with a residual selection."""
    from simspark.plans.graph import ViewCatalog

    rt, cat = runtime(spark, doc_engines(spark, sf)), ViewCatalog()
    stored = X.Rank("E", 100, ("E",))
    cat.register("first_hundred", stored)
    m = rt.run(optimize(X.Rank("E", 50, ("E",)), views=cat).expr)
    return relational.relationalise(m, B.ONLY, ("E",)).where("score >= 0.5").select("o_id", "score")


@query("c6_observed_tuples", "SELECT 'E' AS engine, count(*) AS tuples FROM documents UNION ALL SELECT 'I', 60")
def observed(spark, sf):
    """Rows that engines deliver, counted where they leave them, as the plan runs."""
    from pyspark.sql import Observation

    e, seen, parts = doc_engines(spark, sf), [], []
    for k, n in (("E", None), ("I", 60)):
        o = Observation(k)
        parts.append(fractions(e[k], n).observe(o, F.count(F.lit(1)).alias("n")))
        seen.append((k, o))
    filters.naive_join_topn(*parts, B.AVG, 5).collect()
    return spark.createDataFrame([(k, o.get["n"]) for k, o in seen], "engine string, tuples long")


def queries() -> dict[str, Query]:
    from simspark import surface

    return QUERIES | surface.QUERIES


def oracle_sql() -> dict[str, str]:
    from simspark import surface

    return SQL | surface.SQL
