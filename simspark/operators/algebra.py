"""The operators of the measure algebra, as compositions of DataFrame operations."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from simspark.functions.bags import BagFn
from simspark.model import PAIR, Measure, Tau

_LABELS = {"union": F.array_union, "intersection": F.array_intersect, "difference": F.array_except}


def combine_taus(op: str, a: Tau, b: Tau) -> Tau:
    x, y = set(a), set(b)
    return tuple(sorted({"union": x | y, "intersection": x & y, "difference": x - y}[op]))


def collect(m1: Measure, m2: Measure, op: str):
    """A row for each pair of tuples of the same objects: combined label set, united bag."""
    left, right = m1.df.alias("l"), m2.df.withColumnsRenamed({"tau": "tau2", "bag": "bag2"})
    return left.join(right, PAIR).select(*PAIR, F.array_sort(_LABELS[op]("tau", "tau2")).alias("tau"), F.array_sort(F.concat("bag", "bag2")).alias("bag"))


def _grouped(df):
    return df.groupBy(*PAIR, "tau").agg(F.array_sort(F.flatten(F.collect_list("bag"))).alias("bag"))  # bags hold a value for each engine


def join(m1: Measure, m2: Measure, op: str) -> Measure:
    """Union, intersection or difference join; no grouping where each side has one label set."""
    rows = collect(m1, m2, op)
    known = m1.taus is not None and m2.taus is not None
    taus = {combine_taus(op, a, b) for a in m1.taus for b in m2.taus} if known else None
    single = known and len(m1.taus) == len(m2.taus) == 1
    return Measure(rows if single else _grouped(rows), taus)


def merge(*ms: Measure, set_semantics: bool = False) -> Measure:
    """Bags of the same pair and label set are united; a tuple of one side alone stays."""
    rows = ms[0].df
    for m in ms[1:]:
        rows = rows.unionByName(m.df)
    known = all(m.taus is not None for m in ms)
    return Measure(_grouped(rows.distinct() if set_semantics else rows), frozenset().union(*(m.taus for m in ms)) if known else None)


def subtract(m1: Measure, m2: Measure) -> Measure:
    """Rows of pairs that the other measure lacks, whatever the label sets."""
    return Measure(m1.df.join(m2.df.select(*PAIR).distinct(), PAIR, "left_anti"), m1.taus)


def select(m: Measure, where: Column, taus=None) -> Measure:
    return Measure(m.df.where(where), taus if taus is not None else m.taus)


def map_bags(m: Measure, f: BagFn) -> Measure:
    """Every bag becomes the singleton of its value."""
    return Measure(m.df.withColumn("bag", F.array(f.column(F.col("bag")))), m.taus)


def combined(ms: list[Measure], f: BagFn) -> Measure:
    """Scores of several engines for the same pairs, put into one value."""
    out = ms[0]
    for m in ms[1:]:
        out = join(out, m, "union")
    return map_bags(out, f)
