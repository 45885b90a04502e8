"""The relational layer: measures to tables, top-n, positional columns and set operations."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from simspark.functions.bags import BagFn
from simspark.model import PAIR, Measure, Tau, tau_column
from simspark.scratch import shared_dir


def relationalise(m: Measure, f: BagFn, t: Tau, digits: int | None = 9) -> DataFrame:
    """(q_id, o_id, score) of the rows whose label set is exactly t."""
    value = f.column(F.col("bag"))
    return m.df.where(F.col("tau") == tau_column(t)).select(*PAIR, (F.round(value, digits) if digits is not None else value).alias("score"))


def column_at(df: DataFrame, which: int | str) -> str:
    """A column by name or by position from 1."""
    if isinstance(which, str):
        return which
    if not 1 <= which <= len(df.columns):
        raise ValueError(f"no column {which}: there are {len(df.columns)}")
    return df.columns[which - 1]


def _order(df: DataFrame, col: str):
    return [F.desc(col), *(F.asc(c) for c in df.columns if c != col)]


def top_n(df: DataFrame, n: int | None, col: int | str = "score", per: str | None = None) -> DataFrame:
    """The n rows with the largest values; ties go to the rows that come first in the other columns.

    With ``per``, the n best for each value of that column, pruned before the shuffle.
    """
    if n is None:
        return df
    c = column_at(df, col)
    if per is None:
        return df.orderBy(*_order(df, c)).limit(n)
    rank = F.row_number().over(Window.partitionBy(per).orderBy(*_order(df, c)))
    return df.withColumn("_rn", rank).where(F.col("_rn") <= n).drop("_rn")


def in_blocks(queries: DataFrame, answer: Callable[[DataFrame], DataFrame], most: int = 1000) -> DataFrame:
    """Answers to query objects (q_id, ...) of any number, about ``most`` of which are broadcast at a time.

    ``answer`` makes the rows of one block, whose queries are all there or all absent.  More than one block
    are answered one after another into a table of the shared folder.
    """
    blocks = max(1, -(-queries.count() // most))
    if blocks == 1:
        return answer(F.broadcast(queries))
    path = f"{shared_dir(queries.sparkSession)}/tables/answers-{uuid.uuid4().hex}"
    for b in range(blocks):
        answer(F.broadcast(queries.where(F.pmod(F.xxhash64("q_id"), F.lit(blocks)) == b))).write.mode("append").parquet(path)
    return queries.sparkSession.read.parquet(path)


def measure_top_n(m: Measure, n: int, t: Tau, g: BagFn) -> Measure:
    """The n tuples of label set t with the largest g(bag)."""
    scored = m.df.where(F.col("tau") == tau_column(t)).withColumn("_g", F.round(g.column(F.col("bag")), 9))
    return Measure(scored.orderBy(F.desc("_g"), *PAIR).limit(n).drop("_g"), {t})


def union(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.union(b).distinct()


def difference(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.subtract(b)


def intersection(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersect(b)
