"""Scored streams: windows, late data, running top-n, incremental merge, joins with objects and streams.

The batch twin of each stream is the same transformation over the whole table, which is what a drained
stream must equal.  Checkpoints of streams go to the folder named in spark.checkpoint.dir where set.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from simspark.scratch import shared_dir


def _folder(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/streams"


def source(spark: SparkSession, path: str, per_trigger: int | None = None) -> DataFrame:
    """A Parquet table as a stream: a folder of part files, or a single file, which is picked out of its folder."""
    schema = spark.read.parquet(path).schema
    sc = spark.sparkContext
    at = sc._jvm.org.apache.hadoop.fs.Path(path)
    folder = at.getFileSystem(sc._jsc.hadoopConfiguration()).getFileStatus(at).isDirectory()
    where, _, name = path.rpartition("/")
    reader = spark.readStream.schema(schema)
    if not folder:
        reader = reader.option("pathGlobFilter", name)
    if per_trigger:
        reader = reader.option("maxFilesPerTrigger", per_trigger)
    return reader.parquet(path if folder else where)


def drain(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and give its result as a table of the shared folder.

    A micro-batch that runs again overwrites its own folder.  In complete mode the last batch is the result.
    """
    spark, path = df.sparkSession, f"{_folder(df.sparkSession)}/{uuid.uuid4().hex}"
    done: dict[int, str] = {}

    def keep(batch: DataFrame, number: int) -> None:
        done[number] = f"{path}/rows/{number}"
        batch.write.mode("overwrite").parquet(done[number])

    q = df.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    if not done:
        return spark.createDataFrame([], df.schema)
    return spark.read.schema(df.schema).parquet(*(done.values() if mode == "append" else [done[max(done)]]))


def drain_batches(df: DataFrame, each: Callable[[DataFrame, int], None], checkpoint: str | None = None) -> None:
    """Run a stream, giving each micro-batch to a function; with a checkpoint kept from an earlier run it goes on from there."""
    spark = df.sparkSession
    where = checkpoint or f"{_folder(spark)}/{uuid.uuid4().hex}"
    q = df.writeStream.foreachBatch(each).option("checkpointLocation", where).trigger(availableNow=True).start()
    q.awaitTermination()


def in_memory(df: DataFrame, mode: str = "complete") -> DataFrame:
    """A small result of a drained stream as a table of the driver: for aggregates of few rows only."""
    name = f"stream_{uuid.uuid4().hex}"
    df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{_folder(df.sparkSession)}/{name}").trigger(availableNow=True).start().awaitTermination()
    return df.sparkSession.table(name)


def once(df: DataFrame, key: str, delay: str = "1 hour") -> DataFrame:
    """The first delivery of each key; a key is remembered for ``delay`` of event time."""
    return df.withWatermark("ts", delay).dropDuplicatesWithinWatermark([key])


def tumbling(df: DataFrame, every: str = "1 day") -> DataFrame:
    w = df.groupBy(F.window("ts", every), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return w.select(F.col("window.start").alias("start"), "event_type", "n", "total")


def sliding(df: DataFrame, every: str = "2 days", step: str = "1 day") -> DataFrame:
    w = df.groupBy(F.window("ts", every, step)).agg(F.count("*").alias("n"), F.round(F.max("value"), 6).alias("best"))
    return w.select(F.col("window.start").alias("start"), "n", "best")


def sessions(df: DataFrame, gap: str = "1 hour") -> DataFrame:
    w = df.groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n"))
    return w.select("user_id", F.col("session_window.start").alias("start"), "n")


class Running:
    """A result that grows with every micro-batch, kept as one table for each batch number in a folder.

    A batch reads the table of the batch before it and overwrites its own, so a batch that runs again does no
    harm; only the last two tables stay.  A stream goes on after a restart when it is given the same folder
    and the same checkpoint.
    """

    def __init__(self, spark: SparkSession, folder: str | None = None):
        self.spark, self.base = spark, folder or f"{_folder(spark)}/{uuid.uuid4().hex}"

    def _done(self) -> list[int]:
        """Numbers of the batches whose tables are whole."""
        sc = self.spark.sparkContext
        at = sc._jvm.org.apache.hadoop.fs.Path(self.base)
        fs = at.getFileSystem(sc._jsc.hadoopConfiguration())
        if not fs.exists(at):
            return []
        names = [f.getPath().getName() for f in fs.listStatus(at)]
        whole = lambda n: fs.exists(sc._jvm.org.apache.hadoop.fs.Path(f"{self.base}/{n}/_SUCCESS"))
        return sorted(int(n) for n in names if n.isdigit() and whole(n))

    def __call__(self, batch: DataFrame, number: int) -> None:
        before = [n for n in self._done() if n < number]
        state = batch.sparkSession.read.parquet(f"{self.base}/{before[-1]}") if before else None
        self.step(batch, state).write.mode("overwrite").parquet(f"{self.base}/{number}")
        for old in before[:-1]:
            sc = self.spark.sparkContext
            at = sc._jvm.org.apache.hadoop.fs.Path(f"{self.base}/{old}")
            at.getFileSystem(sc._jsc.hadoopConfiguration()).delete(at, True)

    def step(self, batch: DataFrame, state: DataFrame | None) -> DataFrame:
        raise NotImplementedError

    def result(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.base}/{self._done()[-1]}")


class RunningTop(Running):
    """The n best per query across micro-batches: state is n rows per query, merged with each batch."""

    def __init__(self, spark: SparkSession, n: int, q: str, o: str, score: str, folder: str | None = None):
        super().__init__(spark, folder)
        self.n, self.q, self.o, self.score = n, q, o, score

    def step(self, batch: DataFrame, state: DataFrame | None) -> DataFrame:
        from simspark.operators.relational import top_n

        rows = batch.select(F.col(self.q).cast("string").alias("q_id"), F.col(self.o).alias("o_id"), F.col(self.score).alias("score"))
        best = top_n(rows, self.n, "score", "q_id")
        return best if state is None else top_n(best.unionByName(state), self.n, "score", "q_id")


class RunningMerge(Running):
    """Bags of the same pair and label set grow with every micro-batch."""

    def step(self, batch: DataFrame, state: DataFrame | None) -> DataFrame:
        from simspark.model import Measure
        from simspark.operators.algebra import merge

        return (merge(Measure(batch)) if state is None else merge(Measure(batch), Measure(state))).df
