"""Expressions to DataFrames: one plan for Catalyst, with shared sub-queries kept once."""

from __future__ import annotations

import math
from collections.abc import Mapping
from dataclasses import replace

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from simspark.functions.bags import ONLY, ScoreMap, invert_bounds
from simspark.metrics import QueryMetrics
from simspark.model import MEASURE, Measure, Tau, tau_column
from simspark.operators import algebra as A
from simspark.operators import filters, relational
from simspark.plans import expr as X
from simspark.plans.rules import Context
from simspark.sources.engines import DIGITS, Engine, once, rank_measure, relax

#: Lists of at most so many objects are sent to the other engine.
SHORT = 10_000


def _compare(a: Column, op: str, v) -> Column:
    return {">=": a >= v, ">": a > v, "<": a < v, "<=": a <= v, "=": a == v, "<>": a != v}[op]


def condition(p: X.Pred) -> Column:
    """A predicate over the columns of a measure."""
    if isinstance(p, X.TauPred):
        t = F.col("tau")
        return {"is": lambda: t == tau_column(p.value), "contains": lambda: F.array_contains(t, p.value), "subset": lambda: F.forall(t, lambda x: x.isin(*p.value) if p.value else F.lit(False)), "size": lambda: F.size(t) == p.value}[p.kind]()
    if isinstance(p, X.BagPred):
        bag = F.col("bag")
        for f in p.inner:
            bag = F.array(f.column(bag))
        return _compare(F.round(p.g.column(bag), 9), p.op, p.value)
    return _compare(F.col("q_id" if p.side == "q" else p.column), p.op, p.value)


class ViewStore:
    """Views as tables of a folder, which outlive the runtime that made them."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def get(self, name: str, taus) -> Measure | None:
        from pyspark.errors import AnalysisException

        try:
            return Measure(self.spark.read.schema(MEASURE).parquet(f"{self.path}/{name}"), taus)
        except AnalysisException:  # no such table yet
            return None

    def put(self, name: str, m: Measure) -> Measure:
        m.df.write.mode("overwrite").parquet(f"{self.path}/{name}")
        return Measure(self.spark.read.schema(MEASURE).parquet(f"{self.path}/{name}"), m.taus)


class Runtime:
    """Engines and stored measures of a session; runs expressions and keeps views until released."""

    def __init__(self, spark: SparkSession, engines: Mapping[str, Engine], literals: Mapping[str, Measure] | None = None, keep_views: bool = True, store: ViewStore | None = None):
        self.spark, self.engines, self.literals, self.keep_views, self.store = spark, engines, literals or {}, keep_views, store
        self.views: dict[str, Measure] = {}
        self.kept: list[DataFrame] = []
        self.metrics: list[QueryMetrics] = []  # what early stops over stored rankings have read
        self.calls = 0

    def release(self) -> None:
        for df in [v.df for v in self.views.values()] + self.kept:
            df.unpersist()
        self.views.clear()
        self.kept.clear()

    def context(self, **more) -> Context:
        """What the rules may know of these engines: which of them rank one database."""
        return Context(databases={k: f"{e.db.semanticHash()}/{e.key}" for k, e in self.engines.items()}, **more)

    def _asked(self, r: X.Rank) -> Engine:
        """The engine of a call, over the part of its database that the call names and the engine understands."""
        engine = self.engines[r.engine]
        for p in relax(engine, r.where)[0]:
            engine = engine.over(_compare(F.col(engine.key if p.column == "o_id" else p.column), p.op, p.value))
        return engine

    def _call(self, r: X.Rank) -> Measure:
        """An engine's answer; what it does not understand of the call is checked on a full ranking."""
        rest = relax(self.engines[r.engine], r.where)[1]
        if not rest:
            return rank_measure(self._asked(r), r.n, r.tau, r.f)
        m = rank_measure(self._asked(r), None, r.tau, r.f)
        for p in rest:
            m = A.select(m, condition(p)) if p.column == "o_id" else self._by_property(m, p, self.engines[r.engine])
        if r.n is None:
            return m
        return relational.measure_top_n(m, r.n, r.tau, ONLY) if r.f.direction > 0 else Measure(m.df.orderBy(F.element_at("bag", 1), "o_id").limit(r.n), m.taus)

    def _digest(self, e: X.Expr) -> DataFrame:
        """(q_id, o_id, tau, n, sum, min, max) of a measure: united bags are never built."""
        flat = lambda df: df.select("q_id", "o_id", "tau", "digest.*")
        parts = [F.sum("n").cast("int").alias("n"), F.sum("sum").alias("sum"), F.min("min").alias("min"), F.max("max").alias("max")]
        value = lambda g: F.round(g.digest(F.struct("n", "sum", "min", "max")), 9)
        match e:
            case X.Merge():
                return self._digest(e.left).unionByName(self._digest(e.right)).groupBy("q_id", "o_id", "tau").agg(*parts)
            case X.Join():
                right = self._digest(e.right).select("q_id", "o_id", *[F.col(c).alias(f"{c}_r") for c in ("tau", "n", "sum", "min", "max")])
                rows = self._digest(e.left).join(right, ["q_id", "o_id"])
                t = F.array_sort(A._LABELS[e.op]("tau", "tau_r")).alias("tau")
                rows = rows.select("q_id", "o_id", t, (F.col("n") + F.col("n_r")).alias("n"), (F.col("sum") + F.col("sum_r")).alias("sum"), F.least("min", "min_r").alias("min"), F.greatest("max", "max_r").alias("max"))
                taus = X.possible_taus(e.left), X.possible_taus(e.right)
                return rows if all(x is not None and len(x) == 1 for x in taus) else rows.groupBy("q_id", "o_id", "tau").agg(*parts)
            case X.Subtract():
                return self._digest(e.left).join(self.run(e.right).df.select("q_id", "o_id").distinct(), ["q_id", "o_id"], "left_anti")
            case X.Select(pred=X.BagPred() as p):
                return self._digest(e.child).where(_compare(value(p.g), p.op, p.value))
            case X.Select(pred=X.TauPred() as p):
                return self._digest(e.child).where(condition(p))
            case X.Best():
                own = self._digest(e.child).where(F.col("tau") == tau_column(e.tau))
                return own.orderBy(F.desc(value(e.g)), "q_id", "o_id").limit(e.n)
            case X.Map():
                v = e.f.digest(F.struct("n", "sum", "min", "max"))
                return self._digest(e.child).withColumn("v", v).select("q_id", "o_id", "tau", F.lit(1).alias("n"), F.col("v").alias("sum"), F.col("v").alias("min"), F.col("v").alias("max"))
        return flat(self.run(e).digest())

    def run(self, e: X.Expr):
        """A Measure for measure expressions, a DataFrame for relations."""
        match e:
            case X.Rank():
                self.calls += 1
                return self._read(e) if self.engines[e.engine].index is not None and not e.where else self._call(e)
            case X.Lit():
                return self.literals[e.name]
            case X.Empty():
                return Measure(self.spark.createDataFrame([], MEASURE), ())
            case X.Join():
                return A.join(self.run(e.left), self.run(e.right), e.op)
            case X.SharedScan():
                return self._one_scan(e)
            case X.Merge():
                return A.merge(self.run(e.left), self.run(e.right))
            case X.Subtract():
                return A.subtract(self.run(e.left), self.run(e.right))
            case X.Select():
                m = self.run(e.child)
                if isinstance(e.pred, X.ObjPred) and e.pred.column not in ("o_id", "q_id"):
                    return self._by_property(m, e.pred)
                return A.select(m, condition(e.pred))
            case X.Map():
                return A.map_bags(self.run(e.child), e.f)
            case X.Best():
                return relational.measure_top_n(self.run(e.child), e.n, e.tau, e.g)
            case X.FilterJoin():
                return self._early(e)
            case X.FilterRank():
                return self._prefix(e)
            case X.Completed():
                won, src = self.run(e.winners), self.run(e.source)
                keys = won.df.select("q_id", "o_id", "tau")
                return Measure(src.df.join(F.broadcast(keys), ["q_id", "o_id", "tau"], "left_semi"), won.taus)  # n rows
            case X.View():
                if e.name not in self.views and self.store is not None:
                    self.views[e.name] = self.store.get(e.name, X.possible_taus(e.child)) or self.store.put(e.name, self.run(e.child))
                if e.name not in self.views:
                    m = self.run(e.child)
                    if not self.keep_views:
                        return m
                    self.views[e.name] = Measure(m.df.persist(StorageLevel.MEMORY_AND_DISK), m.taus)
                return self.views[e.name]
            case X.Relation(child=X.Digested() as d):
                rows = self._digest(d.child).where(F.col("tau") == tau_column(e.tau))
                return rows.select("q_id", "o_id", F.round(e.f.digest(F.struct("n", "sum", "min", "max")), 9).alias("score"))
            case X.Relation():
                return relational.relationalise(self.run(e.child), e.f, e.tau)
            case X.Digested():
                return self.run(e.child)
            case X.TopN():
                return relational.top_n(self.run(e.child), e.n)
            case X.RSelect():
                return self.run(e.child).where(_compare(F.col("score"), e.op, e.value))
            case X.RProject():
                return self.run(e.child).select(*e.columns)
            case X.RUnion():
                return relational.union(self.run(e.left), self.run(e.right))
            case X.RDiff():
                return relational.difference(self.run(e.left), self.run(e.right))
            case X.RIntersect():
                return relational.intersection(self.run(e.left), self.run(e.right))
            case X.RWhere():
                return self.run(e.child).where(condition(e.pred))
            case X.RJoin():
                return filters._joined(self.run(e.left), self.run(e.right), e.g)
            case X.RProduct():
                return self.run(e.left).join(self.run(e.right).toDF("q_id", "o_id_2", "score_2"), "q_id")
            case X.RRename():
                return self.run(e.child).toDF(*e.columns)
        raise TypeError(e)

    def _by_property(self, m: Measure, p: X.ObjPred, *first: Engine) -> Measure:
        """A property that the measure does not carry: a semi-join with the objects that have it."""
        for engine in (*first, *self.engines.values()):
            if p.column in engine.db.columns:
                have = engine.db.where(_compare(F.col(p.column), p.op, p.value)).select(F.col(engine.key).cast("long").alias("o_id"))
                return Measure(m.df.join(have, "o_id", "left_semi"), m.taus)
        raise ValueError(f"no database has a column {p.column}")

    def _one_scan(self, e: X.SharedScan) -> Measure:
        self.calls += 1
        a, b = self._asked(e.left), self.engines[e.right.engine]
        raw = once(a.db, [F.lit(a.query).alias("q_id"), F.col(a.key).cast("long").alias("o_id")], {"s1": F.round(a.score(a.db), DIGITS), "s2": F.round(b.score(a.db), DIGITS)})
        s1, s2 = e.left.f.column(F.array("s1")), e.right.f.column(F.array("s2"))
        rows = raw.select("q_id", "o_id", tau_column(tuple(sorted({*e.left.tau, *e.right.tau}))).alias("tau"), F.sort_array(F.array(s1, s2)).alias("bag"))
        return Measure(rows, X.possible_taus(e))

    def _most(self, side: X.Expr, rows: DataFrame) -> float:
        """The best score of a side: as its score map declares, else of its data (no score, or NaN: no bound)."""
        if isinstance(side, X.Rank) and side.f.best is not None:
            return side.f.best
        most = rows.agg(F.max("score")).first()[0]
        return float("inf") if most is None or math.isnan(most) else float(most)

    def _index(self, side: X.Expr) -> filters.RankedSource | None:
        """The stored ranking of a call, cut at its bound, if its engine has one."""
        if not isinstance(side, X.Rank) or side.where or not side.f.order_preserving or side.f.direction < 0:
            return None
        source = self.engines[side.engine].index
        if source is None or side.n is None:
            return source
        short = filters.shortened(source, side.n)
        self.kept.append(short.df)
        return short

    def _read(self, e: X.Rank) -> Measure:
        """A call that is answered from a stored ranking: all of its pages, or those of its first n rows."""
        source = self.engines[e.engine].index
        rows, pages, read = (source.df.drop("stage"), len(source.sizes), sum(source.sizes)) if e.n is None else source.first(e.n)
        self.metrics.append(QueryMetrics(pages, read, 1))
        return Measure.scored(rows.withColumn("score", e.f.column(F.array("score"))), e.tau)

    def _mapped(self, source: filters.RankedSource, f: ScoreMap) -> filters.RankedSource:
        return replace(source, df=source.df.withColumn("score", f.column(F.array("score"))), pulled=0)

    def _prefix(self, e: X.FilterRank) -> Measure:
        """A lower bound on one engine: a stored ranking is read until a page ends below; else the scores are filtered."""
        source = self._index(e.child)
        if source is None or not e.g.strict:
            return A.select(self.run(e.child), F.round(e.g.column(F.col("bag")), 9) >= e.lb)
        self.calls += 1
        value = ScoreMap(e.g.name, lambda r: F.round(e.g.column(F.array(e.child.f.column(r))), 9), lambda r: e.g([e.child.f.plain(r)]))
        found, m = filters.filter_rank(self._mapped(source, value), e.lb)
        self.metrics.append(m)
        rows = source.df.where(F.col("stage") < m.fetches).withColumn("score", e.child.f.column(F.array("score")))
        return A.select(Measure.scored(rows, e.child.tau), F.round(e.g.column(F.col("bag")), 9) >= e.lb)

    def _early(self, e: X.FilterJoin) -> Measure:
        """The least work that bounds allow: stored rankings page by page, a bounded side first, else floors below the join."""
        t = next(iter(X.possible_taus(e)))
        sides = self._bounded_first(e)
        if sides is not None:
            joined = filters._joined(*sides, e.g, True)
            return _of_pairs(relational.top_n(joined, e.n) if e.n is not None else joined.where(F.col("score") >= e.lb), t)
        left, right = self._index(e.left), self._index(e.right)
        if left is not None and right is not None:
            self.calls += 2
            pages = self._mapped(left, e.left.f), self._mapped(right, e.right.f)
            won, m = filters.filter_join_topn(*pages, e.g, e.n, members=True) if e.n is not None else filters.filter_join_value(*pages, e.g, e.lb, members=True)
            self.metrics.append(m)
            return _of_pairs(won, t)
        left, right = (self.run(x).df.select("q_id", "o_id", F.element_at("bag", 1).alias("score")) for x in (e.left, e.right))
        known = e.g.floor is not None and e.g.on_pairs
        if e.n is None:
            if known and any(x.f.best is None for x in (e.left, e.right)):  # the bound of a side is taken from its scores
                left, right = self._keep(left), self._keep(right)
            best = (self._most(e.left, left), self._most(e.right, right)) if known else (0.0, 0.0)
            f1, f2 = invert_bounds(e.g, e.lb, *best)  # without a floor of g no side is filtered
            left = left.where(F.col("score") >= f1) if f1 is not None else left
            right = right.where(F.col("score") >= f2) if f2 is not None else right
            return _of_pairs(filters._joined(left, right, e.g, True).where(F.col("score") >= e.lb), t)
        left, right = self._keep(left), self._keep(right)  # probed, then read again: each engine scores once
        best = (self._most(e.left, left), self._most(e.right, right)) if known else None
        return _of_pairs(filters.inverted_topn(left, right, e.g, e.n, best=best, members=True), t)

    def _keep(self, df: DataFrame) -> DataFrame:
        self.kept.append(df.persist(StorageLevel.MEMORY_AND_DISK))
        return df

    def _bounded_first(self, e: X.FilterJoin) -> tuple[DataFrame, DataFrame] | None:
        """Where one side is a short list and the other engine can be asked for given objects: the list, then its objects only."""
        short = [x.n is not None and x.n <= SHORT for x in (e.left, e.right)]
        if short[0] == short[1]:
            return None
        few, all_ = (e.left, e.right) if short[0] else (e.right, e.left)
        if all_.n is not None or not self.engines[all_.engine].capabilities.random or relax(self.engines[all_.engine], all_.where)[1]:
            return None
        flat = lambda m: m.df.select("q_id", "o_id", F.element_at("bag", 1).alias("score"))
        rows = self.run(few).df.select("q_id", "o_id", F.element_at("bag", 1).alias("score")).collect()  # at most SHORT rows
        listed = self.spark.createDataFrame(rows, "q_id string, o_id long, score double")
        self.calls += 1
        engine, ids = self._asked(all_), [r["o_id"] for r in rows]
        # few ids go to the scan as a predicate, which can skip parts of the table
        named = engine.over(F.col(engine.key).isin(ids)) if len(ids) <= 1000 and engine.capabilities.accepts_predicate else engine.of_objects(listed)
        found = flat(rank_measure(named, None, all_.tau, all_.f))
        return (F.broadcast(listed), found) if short[0] else (found, F.broadcast(listed))


def _of_pairs(joined: DataFrame, t: Tau) -> Measure:
    return Measure(joined.select("q_id", "o_id", tau_column(t).alias("tau"), F.sort_array(F.array("s1", "s2")).alias("bag")), {t})


def to_frame(out: Measure | DataFrame) -> DataFrame:
    return out.flat() if isinstance(out, Measure) else out
