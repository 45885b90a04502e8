"""Top-n and value selections over joins of two ranked sources that stop early.

A ranked source is scored once and laid out by descending score: a ``stage`` column cuts the scores at
quantiles, so that equal scores share a page and no global sort is needed, and Parquet partitions by
stage let a reader fetch a prefix.  Staged joins pull pages until bounds show that no unread pair can
matter.  The constant-job plan probes for one safe bound, inverts it to floors and joins once.
"""

from __future__ import annotations

import math
import time
import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simspark.functions.bags import BagFn, invert_bounds
from simspark.metrics import QueryMetrics
from simspark.operators.relational import top_n


@dataclass
class BatchPolicy:
    """How many more pages the k-th pull takes: ``fixed``, ``doubling``, or ``gap`` (more while far off)."""

    kind: str = "doubling"
    size: int = 1

    def pages(self, pulls: int, gap: float = 0.0) -> int:
        if self.kind == "fixed":
            return self.size
        if self.kind == "doubling":
            return self.size * 2 ** max(0, pulls - 1)
        return self.size * (1 + int(8 * max(0.0, min(1.0, gap))))


@dataclass
class RankedSource:
    """(q_id, o_id, score, stage) of one query in descending pages; ``limit`` bounds what may be pulled."""

    df: DataFrame
    sizes: list[int]
    limit: int | None = None
    pulled: int = 0
    calls: int = field(default=1)
    cost: tuple[int, int] | None = None  # pages and rows behind a single page of a shortened ranking

    @property
    def exhausted(self) -> bool:
        return self.pulled >= len(self.sizes)

    @property
    def rows(self) -> int:
        return sum(self.sizes[: self.pulled])

    def prefix(self) -> DataFrame:
        return self.df.where(F.col("stage") < self.pulled).drop("stage")

    def first(self, n: int) -> tuple[DataFrame, int, int]:
        """The first n rows, and the pages and rows that are read for them."""
        pages, rows = 0, 0
        while rows < n and pages < len(self.sizes):
            rows += self.sizes[pages]
            pages += 1
        return self.df.where(F.col("stage") < pages).drop("stage").orderBy(F.desc("score"), "o_id").limit(n), pages, rows


def prepare(scores: DataFrame, page: int, path: str | None = None, limit: int | None = None) -> RankedSource:
    """Cut (q_id, o_id, score) into pages of about ``page`` rows by score; written by stage, if a path is given.

    With ``limit`` only the first rows by (score, o_id) take part.  Scores are computed once: counting, cutting
    and laying out read them where they are kept.  A page is never less than a part in 10,000 of the rows.
    """
    if limit is not None:
        scores = scores.orderBy(F.desc("score"), "o_id").limit(limit)
    scores = kept = scores.persist(StorageLevel.MEMORY_AND_DISK)
    n = scores.count()
    pages = max(1, min(10_000, math.ceil(n / page)))
    cuts = scores.agg(F.percentile_approx("score", [1 - k / pages for k in range(1, pages)] or [0.5], 20_000).alias("c")).first()["c"] if pages > 1 and n else []
    bounds = sorted(set(cuts or []), reverse=True)
    table = F.array(*map(F.lit, bounds)) if bounds else F.array().cast("array<double>")
    steps = F.array(*[F.lit(1 << b) for b in reversed(range(max(1, len(bounds)).bit_length()))])
    # pages before a score: cuts that are over it, found by binary search
    far = F.aggregate(steps, F.lit(0), lambda at, s: F.when((at + s <= len(bounds)) & (F.get(table, F.least(at + s, F.lit(len(bounds))) - 1) > F.col("score")), at + s).otherwise(at))
    staged = scores.withColumn("stage", far if bounds else F.lit(0))
    if path:
        where = f"{path}/ranked-{uuid.uuid4().hex}"
        staged.repartition("stage").write.partitionBy("stage").parquet(where)
        staged = scores.sparkSession.read.parquet(where)
    else:
        staged = staged.persist(StorageLevel.MEMORY_AND_DISK)
    counts = {r["stage"]: r["count"] for r in staged.groupBy("stage").count().collect()}  # one row for each page
    found = sorted(counts)
    order = {s: i for i, s in enumerate(found)}
    if found != list(range(len(found))):
        renumber = F.create_map(*[F.lit(x) for kv in order.items() for x in kv])
        staged = staged.withColumn("stage", renumber[F.col("stage")])
    if path:
        kept.unpersist()
    return RankedSource(staged, [counts[s] for s in found], limit)


def prepare_all(jobs: list[Callable[[], RankedSource]]) -> list[RankedSource]:
    """Several engines asked at the same time: their jobs share the cluster."""
    with ThreadPoolExecutor(max_workers=max(1, len(jobs))) as pool:
        return list(pool.map(lambda job: job(), jobs))


def _state(a: RankedSource, b: RankedSource, g: BagFn) -> tuple[DataFrame, Callable[[], dict]]:
    """What the pages read so far join to, and a job that finds the scores at their ends."""
    left, right = a.prefix().withColumnRenamed("score", "s1"), b.prefix().withColumnRenamed("score", "s2")
    both = left.join(right, ["q_id", "o_id"], "full_outer")
    lone1, lone2 = F.when(F.col("s2").isNull(), F.col("s1")), F.when(F.col("s1").isNull(), F.col("s2"))

    def ends() -> dict:
        row = both.agg(F.max(lone1).alias("h1"), F.max(lone2).alias("h2"), F.min("s1").alias("l1"), F.min("s2").alias("l2")).first().asDict()
        row["h1"] = row["l1"] if row["h1"] is None else row["h1"]
        row["h2"] = row["l2"] if row["h2"] is None else row["h2"]
        return row

    joined = both.where(F.col("s1").isNotNull() & F.col("s2").isNotNull()).select("q_id", "o_id", F.round(g.of_pair(F.col("s1"), F.col("s2")), 9).alias("score"), "s1", "s2")
    return joined, ends


def _pull(s: RankedSource, policy: BatchPolicy, pulls: int, m: QueryMetrics, gap: float = 0.0) -> None:
    before, rows = s.pulled, s.rows
    s.pulled = min(len(s.sizes), s.pulled + max(1, policy.pages(pulls, gap)))
    if s.cost and s.pulled > before:
        m.fetches += s.cost[0]
        m.tuples += s.cost[1]
        return
    m.fetches += s.pulled - before
    m.tuples += s.rows - rows


def _loop(a: RankedSource, b: RankedSource, g: BagFn, policy: BatchPolicy, bound) -> tuple[DataFrame, QueryMetrics]:
    """Pull until neither side can bring a pair of at least the bound that the joined rows give."""
    if not g.on_pairs:
        raise ValueError(f"{g.name} does not keep the order of its members: no early stop")
    a.pulled = b.pulled = 0
    m, began, pulls = QueryMetrics(calls=2), time.time(), 1
    _pull(a, policy, pulls, m)
    _pull(b, policy, pulls, m)
    while True:
        joined, ends = _state(a, b, g)
        s, x = prepare_all([ends, lambda now=joined: bound(now)])
        reach = lambda u, v: x is None or u is None or v is None or round(g([u, v]), 9) >= x
        need2 = not b.exhausted and reach(s["h1"], s["l2"])
        need1 = not a.exhausted and reach(s["l1"], s["h2"])
        m.stages.append({"x": x, **s, "pages1": a.pulled, "pages2": b.pulled})
        if not (need1 or need2):
            m.seconds = time.time() - began
            return joined, m
        pulls += 1
        gap = 1.0 if x is None else abs(x - g([s["l1"], s["l2"]])) / max(abs(x), 1e-9)
        if need1:
            _pull(a, policy, pulls, m, gap)
        if need2:
            _pull(b, policy, pulls, m, gap)


def filter_join_topn(a: RankedSource, b: RankedSource, g: BagFn, n: int, policy: BatchPolicy | None = None, members: bool = False) -> tuple[DataFrame, QueryMetrics]:
    """The n best joined pairs by g, with as few pages as bounds allow; with ``members`` also both scores s1 and s2."""

    def nth(joined: DataFrame):
        best = top_n(joined.select("q_id", "o_id", "score"), n).agg(F.count("*").alias("k"), F.min("score").alias("x")).first()
        return best["x"] if best["k"] >= n else None

    joined, m = _loop(a, b, g, policy or BatchPolicy(), nth)
    return top_n(joined.select("q_id", "o_id", "score") if not members else joined, n), m


def filter_join_value(a: RankedSource, b: RankedSource, g: BagFn, lb: float, policy: BatchPolicy | None = None, members: bool = False) -> tuple[DataFrame, QueryMetrics]:
    """All joined pairs whose value is at least lb."""
    joined, m = _loop(a, b, g, policy or BatchPolicy(), lambda _: lb)
    return (joined if members else joined.select("q_id", "o_id", "score")).where(F.col("score") >= lb), m


def filter_rank(a: RankedSource, lb: float, policy: BatchPolicy | None = None) -> tuple[DataFrame, QueryMetrics]:
    """Objects of one source with score at least lb; pulling stops at the first page that ends below."""
    m, began, pulls = QueryMetrics(calls=1), time.time(), 0
    a.pulled = 0
    while not a.exhausted:
        pulls += 1
        _pull(a, policy or BatchPolicy(), pulls, m)
        if a.df.where(F.col("stage") == a.pulled - 1).agg(F.min("score")).first()[0] < lb:
            break  # the last page read ends below the bound
    m.seconds = time.time() - began
    return a.prefix().where(F.col("score") >= lb), m


def bounded_join(s1: DataFrame, s2: DataFrame, g: BagFn, lb: float, best: tuple[float, float] | None = None) -> DataFrame:
    """All joined pairs of value at least lb; floors from inversion are filters below the join."""
    best = best or (100.0, 100.0)
    f1, f2 = invert_bounds(g, lb, *best)
    left = s1.where(F.col("score") >= f1) if f1 is not None else s1
    right = s2.where(F.col("score") >= f2) if f2 is not None else s2
    joined = left.withColumnRenamed("score", "s1").join(right.withColumnRenamed("score", "s2"), ["q_id", "o_id"])
    return joined.select("q_id", "o_id", F.round(g.of_pair(F.col("s1"), F.col("s2")), 9).alias("score")).where(F.col("score") >= lb)


def inverted_topn(s1: DataFrame, s2: DataFrame, g: BagFn, n: int, probe: int = 20, best: tuple[float, float] | None = None, members: bool = False) -> DataFrame:
    """The n best joined pairs with two jobs: a probe for a safe bound, then one bounded join.

    With ``members`` also both scores s1 and s2.  Both sides are read twice: give scores that are kept.
    """
    some1 = s1.orderBy(F.desc("score"), "o_id").limit(probe * n)
    row = top_n(_joined(some1, s2, g), n).agg(F.count("*").alias("k"), F.min("score").alias("x")).first()
    if row["k"] >= n and row["x"] != float("-inf"):
        f1, f2 = invert_bounds(g, row["x"], *(best or (100.0, 100.0)))
        s1 = s1.where(F.col("score") >= f1) if f1 is not None else s1
        s2 = s2.where(F.col("score") >= f2) if f2 is not None else s2
    return top_n(_joined(s1, s2, g, members), n)


def inverted_topn_batch(s1: DataFrame, s2: DataFrame, g: BagFn, n: int, probe: int = 20) -> DataFrame:
    """The n best joined pairs of every query object, with a bound of its own for each query.

    One plan without a driver round trip: probes, bounds and the bounded join are keyed by q_id.  Bounds are
    one row for each query; queries whose probe joins fewer than n rows get no floor.
    """
    if not g.floor or not g.on_pairs:
        return top_n(_joined(s1, s2, g), n, "score", "q_id")
    some = top_n(s1.select("q_id", "o_id", "score"), probe * n, "score", "q_id")
    bound = top_n(_joined(some, s2, g), n, "score", "q_id").groupBy("q_id").agg(F.count("*").alias("k"), F.min("score").alias("x"))
    best = s1.groupBy("q_id").agg(F.max("score").alias("b1")).join(s2.groupBy("q_id").agg(F.max("score").alias("b2")), "q_id").join(bound, "q_id", "left")
    sure = (F.coalesce(F.col("k"), F.lit(0)) >= n) & F.col("x").isNotNull()
    floor = lambda other: F.when(sure, g.floor(F.col("x"), F.col(other)) - 1e-9 * F.greatest(F.lit(1.0), F.abs("x"))).otherwise(F.lit(float("-inf")))
    floors = best.select("q_id", floor("b2").alias("f1"), floor("b1").alias("f2"))
    left = s1.join(floors.select("q_id", "f1"), "q_id").where("score >= f1").drop("f1")
    right = s2.join(floors.select("q_id", "f2"), "q_id").where("score >= f2").drop("f2")
    return top_n(_joined(left, right, g), n, "score", "q_id")


def _joined(s1: DataFrame, s2: DataFrame, g: BagFn, members: bool = False) -> DataFrame:
    joined = s1.withColumnRenamed("score", "s1").join(s2.withColumnRenamed("score", "s2"), ["q_id", "o_id"])
    return joined.select("q_id", "o_id", F.round(g.of_pair(F.col("s1"), F.col("s2")), 9).alias("score"), *(["s1", "s2"] if members else []))


def naive_join_topn(s1: DataFrame, s2: DataFrame, g: BagFn, n: int | None) -> DataFrame:
    return top_n(_joined(s1, s2, g), n)


def shortened(source: RankedSource, n: int) -> RankedSource:
    """A ranking that ends after its first n rows, as one page; its rows are in memory of the executors."""
    rows, pages, read = source.first(n)
    rows = rows.withColumn("stage", F.lit(0)).persist(StorageLevel.MEMORY_AND_DISK)
    return RankedSource(rows, [min(read, n)] if read else [], n, cost=(pages, read))


def naive_metrics(a: RankedSource, b: RankedSource) -> QueryMetrics:
    """What reading both sources to their ends takes."""
    return QueryMetrics(len(a.sizes) + len(b.sizes), sum(a.sizes) + sum(b.sizes), 2)


@dataclass(frozen=True)
class Filter:
    """z(value) >= lb, as a stop rule for one source or a pair of sources."""

    z: BagFn
    lb: float


_DECLARED: dict[str, BagFn] = {}


def register_filter(fn: str, z: BagFn) -> None:
    """Declare the stop function of a user's bag function: one that keeps order and is never below it."""
    if not z.on_pairs:
        raise ValueError(f"{z.name} does not keep the order of its members")
    _DECLARED[fn] = z


def derive_filter(g: BagFn, op: str, bound: float) -> Filter | None:
    """The stop rule of a selection g(bag) op bound, if it has one."""
    z = _DECLARED.get(g.name, g)
    return Filter(z, bound) if op in (">=", ">", "=") and z.on_pairs else None


def combine_filters(*fs: Filter | None) -> list[Filter]:
    """Of a conjunction every rule may stop; the tightest of each function is enough."""
    best: dict[str, Filter] = {}
    for f in fs:
        if f and (f.z.name not in best or f.lb > best[f.z.name].lb):
            best[f.z.name] = f
    return list(best.values())
