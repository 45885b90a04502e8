"""Tables in the shared folder of the cluster, and small helpers for Arrow batches."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterable, Iterator
from contextlib import contextmanager
from contextvars import ContextVar

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simspark.scratch import shared_dir

#: A key with more rows than HOT_ROWS may be looked up without a shuffle, the HOT_KEYS most frequent ones at most.
HOT_KEYS, HOT_ROWS = 256, 64


def shared_table(df: DataFrame, name: str) -> DataFrame:
    """Write once to the shared folder and read back: cuts lineage and survives lost executors."""
    path = f"{shared_dir(df.sparkSession)}/tables/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._shared_path = path
    if (made := _MADE.get()) is not None:
        made.append(out)
    return out


_MADE: ContextVar[list[DataFrame] | None] = ContextVar("made", default=None)


@contextmanager
def passing_tables() -> Iterator[list[DataFrame]]:
    """Tables written inside are deleted at the end, but for those that are taken out of the list."""
    made: list[DataFrame] = []
    token = _MADE.set(made)
    try:
        yield made
    finally:
        _MADE.reset(token)
        for table in made:
            drop_table(table)


def drop_table(df: DataFrame) -> None:
    """Delete a table that ``shared_table`` wrote and nothing reads any more."""
    path = getattr(df, "_shared_path", None)
    if path:
        sc = df.sparkSession.sparkContext
        where = sc._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(sc._jsc.hadoopConfiguration()).delete(where, True)


def hot_keys(counts: DataFrame, key: str, n: str = "n") -> list:
    """The most frequent keys of a table (key, n), at most ``HOT_KEYS``.  Every other key has at most ``HOT_ROWS`` rows or one part in ``HOT_KEYS`` of all."""
    return [r[0] for r in counts.where(F.col(n) > HOT_ROWS).orderBy(F.desc(n), key).limit(HOT_KEYS).select(key).collect()]


def lookup(rows: DataFrame, table: DataFrame, key: str, hot: list | None = None, how: str = "left") -> DataFrame:
    """``rows`` with the columns of the one row that ``table`` has for their key; no task gets all rows of a frequent key.

    Rows of the ``HOT_KEYS`` most frequent keys (``hot``, if they are known) stay where they are and are sent
    their rows of ``table``, so many at most; the others are joined by shuffle.  Keys are not null.
    """
    if hot is None:
        hot = hot_keys(rows.groupBy(key).agg(F.count("*").alias("n")), key)
    if not hot:
        return rows.join(table, key, how)
    kind = rows.schema[key].dataType
    named = F.broadcast(rows.sparkSession.createDataFrame([(k,) for k in hot], f"{key} {kind.simpleString()}"))
    few = F.broadcast(table.join(named, key, "left_semi"))  # a row for each hot key at most
    return rows.join(named, key, "left_semi").join(few, key, how).unionByName(rows.join(named, key, "left_anti").join(table, key, how))


def column(batch: pa.RecordBatch, name: str) -> pa.Array:
    return batch.column(batch.schema.get_field_index(name))


def batches(work: Callable[[pa.RecordBatch], Iterable[dict]], schema: pa.Schema) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """A mapInArrow function from one that makes column dictionaries out of a batch."""

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            if batch.num_rows:
                for cols in work(batch):
                    yield pa.RecordBatch.from_arrays([pa.array(cols[f.name], f.type) if isinstance(cols[f.name], (list, np.ndarray)) else cols[f.name].cast(f.type) for f in schema], schema=schema)

    return run
