"""Shards of near-equal bytes by sampled splitters; DataFrame functions only.

1. A size-weighted sample of record keys gives weighted quantiles, the splitters.  2. Records are
range-partitioned by them; a range with more than its share of records is subdivided by further hash
bits of the key, one that a single key fills by the record id, and one that equal records fill by their
place in the table.  3. Exact bytes and records of all cells give every cell's offset in the global
order, a running sum inside each cell gives every record's, and the record's shard is the eighth of all
bytes that it lies in.

The key is the hash of the text, so equal texts are neighbours and go to one shard together, if the group
holds at most the share ``together`` of a shard's bytes: that is the parameter of what balance may cost,
as a shard is off by one such group at most on either side.  Larger groups are cut where a shard ends.
Only ids, sizes and hashes are shuffled.

Edge cases: null text is empty; null ids, ties and repeated rows are ordinary records; an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from simspark.llm._io import shared_table

RANGES, SAMPLE_PER_RANGE, MOST_RANGES, TOGETHER = 256, 64, 65_536, 0.02


def _records(docs: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.xxhash64(text).alias("key"), F.xxhash64("doc_id").alias("tie"), F.monotonically_increasing_id().alias("place"))


def splitters(records: DataFrame, total: int, ranges: int) -> list[int]:
    """Distinct boundaries: a key belongs behind every boundary that is not over it."""
    expected = ranges * SAMPLE_PER_RANGE
    chance = F.least(F.lit(1.0), F.col("size") * (expected / max(total, 1)))
    toss = F.shiftrightunsigned(F.xxhash64("tie", "key", F.lit("sample")), 11) / float(1 << 53)
    rows = records.where(toss < chance).select("key", (F.col("size") / chance).alias("w")).collect()  # about `expected` rows
    if not rows:
        return []
    rows.sort()
    ends = np.cumsum([r["w"] for r in rows])
    at = np.searchsorted(ends, ends[-1] * np.arange(1, ranges) / ranges)
    return sorted({int(rows[min(i, len(rows) - 1)]["key"]) for i in at})


def _range_of(key: Column, cuts: list[int]) -> Column:
    """Number of boundaries not over the key, by binary search in a literal array."""
    if not cuts:
        return F.lit(0)
    table = F.array(*map(F.lit, cuts)) if len(cuts) <= 512 else F.from_json(F.lit(str(cuts)), "array<bigint>")
    steps = F.array(*[F.lit(1 << b) for b in reversed(range(len(cuts).bit_length()))])
    far = lambda at, s: F.when((at + s <= len(cuts)) & (F.get(table, F.least(at + s, F.lit(len(cuts))) - 1) <= key), at + s).otherwise(at)
    return F.aggregate(steps, F.lit(0), far)


def _subdivided(cells: DataFrame, by: Column, limit: int, salt: int) -> DataFrame:
    """Cells with more than ``limit`` records are split by a hash of ``by``; the order of cells is kept."""
    over = cells.groupBy("cell").count().where(F.col("count") > limit).select("cell", F.ceil(F.col("count") / limit).alias("parts"))
    over = shared_table(over, "over")
    if over.isEmpty():
        return cells
    split = cells.join(F.broadcast(over), "cell", "left")  # fewer rows than records / limit
    part = F.when(F.col("parts").isNull(), F.lit(0)).otherwise(F.pmod(F.xxhash64(by, F.lit(salt)), F.col("parts")))
    return split.withColumn("cell", F.concat(F.col("cell"), F.array(part.cast("int")))).drop("parts")


def shards(docs: DataFrame, n: int = 8, ranges: int | None = None, together: float = TOGETHER) -> DataFrame:
    """(doc_id, size, text_crc32, shard, slot) of every row."""
    records = shared_table(_records(docs), "records")
    count, total = records.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
    ranges = ranges or int(min(MOST_RANGES, max(RANGES, count // 100_000)))
    limit = max(256, 2 * count // ranges)
    cells = records.withColumn("cell", F.array(_range_of(F.col("key"), splitters(records, total, ranges))))
    for salt, by in enumerate(("key", "tie", "place"), 1):
        cells = _subdivided(cells, F.col(by), limit, salt)
    cells = cells.withColumn("cell", F.concat_ws("/", F.transform("cell", lambda x: F.lpad(x.cast("string"), 10, "0"))))
    sums = cells.groupBy("cell").agg(F.sum("size").alias("bytes"), F.count("*").alias("rows"))
    before = Window.orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)  # one row for each cell
    sums = sums.select("cell", F.coalesce(F.sum("bytes").over(before), F.lit(0)).alias("byte0"), F.coalesce(F.sum("rows").over(before), F.lit(0)).alias("row0"))
    inside = Window.partitionBy("cell").orderBy("key", "tie", "size", "place")
    upto, group = inside.rowsBetween(Window.unboundedPreceding, 0), Window.partitionBy("cell", "key")
    placed = cells.join(sums, "cell").withColumn("at", F.col("byte0") + F.sum("size").over(upto) - F.col("size")).withColumn("row", F.col("row0") + F.row_number().over(inside) - 1)
    placed = placed.withColumn("g0", F.min("at").over(group)).withColumn("g", F.sum("size").over(group))
    middle = F.when(F.col("g") <= together * total / n, F.col("g0") + F.col("g") / 2).otherwise(F.col("at") + F.col("size") / 2)
    placed = placed.withColumn("shard", F.least(F.lit(n - 1), F.floor(middle * n / max(total, 1))).cast("int"))
    placed = shared_table(placed.select("doc_id", "size", "text_crc32", "shard", "row"), "placed")
    first = {r["shard"]: r["first"] for r in placed.groupBy("shard").agg(F.min("row").alias("first")).collect()}  # n rows
    start = F.coalesce(*[F.when(F.col("shard") == s, F.lit(v)) for s, v in first.items()], F.lit(0)) if first else F.lit(0)
    return placed.withColumn("slot", (F.col("row") - start).cast("long")).drop("row")


def as_query(docs: DataFrame) -> DataFrame:
    """The digest columns of the registered query; sizes are near equal, so the law is ``bytes``."""
    return shards(docs).select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
