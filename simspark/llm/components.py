"""Connected components of an edge table, by alternating star contractions.

Each round costs two keyed shuffles of the edge table.  The least neighbours of the nodes are aggregated in
the tasks first and written; the nodes with most neighbours (``_io.HOT_KEYS`` at most) are then joined where
their edges lie, so that no task and no driver ever holds the neighbourhood of a hub.  Rounds are written to
the shared folder, and each takes the place of the one before.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simspark.llm._io import drop_table, hot_keys, lookup, shared_table


def _outward(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Every larger neighbour of a node is tied to the least node around it; and the table that is read for it."""
    both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = shared_table(both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("m"), F.count("*").alias("n")), "least")
    up = edges.select(F.col("b").alias("a"), F.col("a").alias("v"))  # an edge holds its larger node first
    tied = lookup(up, least.select("a", "m"), "a", hot_keys(least, "a"), "inner")
    return tied.select(F.col("v").alias("a"), F.col("m").alias("b")), least


def _inward(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """A node and its smaller neighbours are tied to the least of them; and the table that is read for it."""
    least = shared_table(edges.groupBy("a").agg(F.min("b").alias("m"), F.count("*").alias("n")), "least")
    ties = lookup(edges, least.select("a", "m"), "a", hot_keys(least, "a"), "inner").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return ties.union(least.select("a", F.col("m").alias("b"))).distinct(), least


def connected(edges: DataFrame) -> DataFrame:
    """(a, b): b is the least node of a's component, for every node that is not itself least.

    ``edges`` has comparable columns a and b.  Loops and repeated edges are allowed; nulls are not.
    """
    now = shared_table(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    seen = None
    while True:  # a round that changes nothing is the last; the number of rounds grows with the logarithm of the nodes
        mark = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if mark == seen or not mark[0]:
            return now
        seen = mark
        out, around = _outward(now)
        out = shared_table(out, "edges")
        new, below = _inward(out)
        new = shared_table(new, "edges")
        for t in (now, around, out, below):
            drop_table(t)
        now = new


def labels(n: int, a: np.ndarray, b: np.ndarray, start: np.ndarray | None = None) -> np.ndarray:
    """Least index of each of n nodes' component; ``start`` carries the result over earlier edges."""
    lab = np.arange(n) if start is None else start
    while len(a):
        x, y = lab[a], lab[b]
        differ = x != y
        if not differ.any():
            break
        a, b, x, y = a[differ], b[differ], x[differ], y[differ]
        low = np.minimum(x, y)
        np.minimum.at(lab, x, low)
        np.minimum.at(lab, y, low)
        while not np.array_equal(nxt := lab[lab], lab):
            lab = nxt
    return lab
