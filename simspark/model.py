"""The measure: scored pairs with a label set and a bag of scores, as a DataFrame of four columns."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

MEASURE = T.StructType([T.StructField("q_id", T.StringType()), T.StructField("o_id", T.LongType()), T.StructField("tau", T.ArrayType(T.StringType())), T.StructField("bag", T.ArrayType(T.DoubleType()))])
RELATION = T.StructType([T.StructField("q_id", T.StringType()), T.StructField("o_id", T.LongType()), T.StructField("score", T.DoubleType())])
ALL = None
PAIR = ["q_id", "o_id"]
Tau = tuple[str, ...]


def tau(*labels: str) -> Tau:
    return tuple(sorted(set(labels)))


def tau_column(t: Tau) -> Column:
    return F.array(*map(F.lit, t)).cast("array<string>")


class Measure:
    """A measure with the label sets its rows may have (None: unknown)."""

    def __init__(self, df: DataFrame, taus: Iterable[Tau] | None = None):
        self.df = df.select("q_id", "o_id", "tau", "bag")
        self.taus = frozenset(taus) if taus is not None else None

    @classmethod
    def literal(cls, spark: SparkSession, rows: list[tuple]) -> Measure:
        rows = [(str(q), o, sorted(set(t)), sorted(map(float, b))) for q, o, t, b in rows]
        return cls(spark.createDataFrame(rows, MEASURE), {tuple(r[2]) for r in rows})

    @classmethod
    def scored(cls, df: DataFrame, t: Tau) -> Measure:
        """From (q_id, o_id, score): singleton bags of one label set."""
        return cls(df.select("q_id", "o_id", tau_column(t).alias("tau"), F.array("score").alias("bag")), {t})

    def violations(self) -> DataFrame:
        """Rows that break the contract: a repeated (pair, label set), an unsorted one, or an unfit bag."""
        canonical = F.col("tau").isNotNull() & (F.array_sort(F.array_distinct("tau")) == F.col("tau")) & (F.size("bag") > 0) & (F.array_sort("bag") == F.col("bag")) & F.forall("bag", lambda x: x.isNotNull() & ~F.isnan(x))
        twice = self.df.groupBy("q_id", "o_id", "tau").count().where("count > 1").select("q_id", "o_id", F.lit("repeated").alias("what"))
        return twice.union(self.df.where(~F.coalesce(canonical, F.lit(False))).select("q_id", "o_id", F.lit("not canonical").alias("what")))

    def flat(self) -> DataFrame:
        """Scalar columns only, for comparison."""
        return self.df.select("q_id", "o_id", F.array_join("tau", ",").alias("tau"), F.array_join(F.transform("bag", lambda x: F.round(x, 6).cast("string")), " ").alias("bag"))

    def digest(self) -> DataFrame:
        """Bags as (n, sum, min, max), enough for min, max, avg, sum and count."""
        total = F.aggregate("bag", F.lit(0.0), lambda s, x: s + x)
        return self.df.select("q_id", "o_id", "tau", F.struct(F.size("bag").alias("n"), total.alias("sum"), F.array_min("bag").alias("min"), F.array_max("bag").alias("max")).alias("digest"))
