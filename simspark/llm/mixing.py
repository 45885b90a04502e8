"""A mix of sources with target weights, packed into fixed-length blocks of words.

Every source is a run of its documents in pseudorandom order, cut into blocks of ``block`` words and a
shorter tail.  Targets are shared out by weight and stop at ``most`` times a source's size.  A source
gives its blocks in passes; within a pass, slot k takes block pi(k) of a pseudorandom permutation of its
own (a chain of keyed swaps, computed inside Spark), and the tail comes last; the last slot is cut to
meet the target to the word.  A source's slots are dealt to the output shards by multinomial draws, first
to groups of shards and then inside each group, in tasks; so the draws of a source add up to its slots
and a shard holds ``SHARD_SLOTS`` slots on average.  Slots are then joined with blocks by (source, block).

No document exceeds ``most`` times its size, since a pass takes every block once.  All draws are seeded,
so reruns agree.  Word offsets come from running sums over groups of buckets, buckets and rows, so a
source of any share is spread over many tasks, and so are rows that are equal.  The driver holds sums
and hot keys only; one task sorts a row for each source.

Edge cases: null text has no words; a null source is a source of its own, last in order; documents
without words take nothing; repeated rows are documents of their own; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from simspark.llm import textbytes as T
from simspark.llm._io import column, drop_table, hot_keys, lookup, shared_table

WORD = r"[^\x20\x09-\x0D]+"
SHARD_SLOTS, SHARD_GROUPS, BUCKET_ROWS, BUCKET_GROUP = 1024, 1024, 2000, 4096
ROW = "_mix_row"  # key of a row
_SWAPS = 24


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def with_targets(sources: DataFrame, most: int = 3) -> DataFrame:
    """(.., target) of sources (words, weight): all words shared by weight, at most ``most`` times a source's own.

    Sources fill up in the order of words for each unit of weight; the first that does not fill up sets the
    share of a unit for all that follow.  One task sorts the sources.
    """
    all_ = Window.partitionBy()
    before = Window.orderBy(F.col("words") / F.col("weight"), "sid").rowsBetween(Window.unboundedPreceding, -1)
    full = F.coalesce(F.sum(F.lit(most) * F.col("words")).over(before), F.lit(0))
    used = F.coalesce(F.sum("weight").over(before), F.lit(0))
    unit = (F.sum("words").over(all_) - full) / (F.sum("weight").over(all_) - used)
    found = sources.withColumn("unit", unit).withColumn("stops", F.col("unit") * F.col("weight") > most * F.col("words"))
    share = F.max(F.when(~F.col("stops"), F.col("unit"))).over(all_)
    return found.withColumn("target", F.when(F.col("stops"), most * F.col("words")).otherwise(share * F.col("weight")).cast("double")).drop("unit", "stops")


@dataclass(frozen=True)
class Mix:
    """rows: a row for each document, with its source's plan; slots: what each output slot takes."""

    rows: DataFrame
    slots: DataFrame
    block: int


def _permuted(k: Column, n: Column, key: Column) -> Column:
    """The k-th of 0..n-1 in a pseudorandom order given by ``key``: swap-or-not rounds."""

    def swap(x: Column, r: Column) -> Column:
        other = F.pmod(F.pmod(F.xxhash64(key, r), n) - x, n)
        return F.when(F.xxhash64(key, r, F.greatest(x, other)).bitwiseAND(F.lit(1)) == 1, other).otherwise(x)

    return F.aggregate(F.sequence(F.lit(0), F.lit(_SWAPS - 1)), k, swap)


def _dealt(parts: DataFrame, shards: int, seed: int, inner: bool) -> DataFrame:
    """Runs of slots [first, first + many) of sources, dealt to groups of shards or, inside a group, to shards."""
    groups = min(shards, SHARD_GROUPS)
    edge = [shards * g // groups for g in range(groups + 1)]
    kept = ["sid", "full", "per", "slots", "cut", "tail", "key"]

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for r in range(batch.num_rows):
                one = {f: column(batch, f)[r].as_py() for f in (*kept, "place", "first", "many")}
                own = range(edge[one["place"]], edge[one["place"] + 1]) if inner else range(groups)
                share = np.full(len(own), 1 / len(own)) if inner else np.diff(edge) / shards
                counts = np.random.default_rng([seed, one["sid"], one["place"], int(inner)]).multinomial(one["many"], share)
                ends = np.cumsum(counts) + one["first"]
                some = np.flatnonzero(counts)
                cols = {**{f: np.full(len(some), one[f], np.int64) for f in kept}, "place": some + own[0], "first": (ends - counts)[some], "many": counts[some]}
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in cols.values()], names=list(cols))

    return parts.select(*kept, "place", "first", "many").mapInArrow(run, ", ".join(f"{f} bigint" for f in (*kept, "place", "first", "many")))


def _planned(rows: DataFrame, block: int, most: int, seed: int, weights) -> DataFrame:
    """A row for each source: its number, size, target, blocks and slots."""
    found = rows.groupBy("skey", "source").agg(F.sum("size").alias("words"), F.count("*").alias("n"))
    order = Window.orderBy(F.col("source").isNull(), "source")  # UTF-8 sorts by code point; a row for each source
    found = found.withColumn("sid", F.row_number().over(order).cast("long") - 1)
    found = with_targets(found.withColumn("weight", weights(F.col("sid"))), most)
    words, b = F.col("words"), F.lit(block)
    ceil = lambda x, y: F.ceil(x / y).cast("long")
    div = lambda x, y: F.when(y > 0, F.floor(x / y)).otherwise(0).cast("long")
    out = found.withColumn("want", F.least(F.round("target").cast("long"), most * words)).withColumn("full", div(words, b)).withColumn("tail", words - F.col("full") * b)
    out = out.withColumn("per", F.col("full") + (F.col("tail") > 0).cast("long")).withColumn("whole", div(F.col("want"), words))
    out = out.withColumn("rest", F.col("want") - F.col("whole") * words)
    out = out.withColumn("more", F.when(F.col("rest") > F.col("full") * b, F.col("per")).otherwise(ceil(F.col("rest"), b)))
    # words of the last slot
    cut = F.when(F.col("rest") > 0, F.col("rest") - (F.least("more", "full") - (F.col("more") <= F.col("full")).cast("long")) * b).otherwise(0).cast("long")
    out = out.withColumn("cut", cut).withColumn("slots", F.col("whole") * F.col("per") + F.col("more"))
    return out.withColumn("buckets", F.greatest(F.lit(1).cast("long"), ceil(F.col("n"), F.lit(BUCKET_ROWS)))).withColumn("key", F.col("sid") + seed * 1_000_003).withColumnRenamed("words", "source_size")


def mix(docs: DataFrame, block: int = 256, most: int = 3, seed: int = 7, weights=lambda i: i % 3 + 1) -> Mix:
    """Plan a mix of all documents (slots are made out of few rows, so joins with them must not go by estimates); ``weights`` makes a column of the weight of the i-th source in code-point order.

    A column ``ROW`` of ``docs`` is taken as the key of each row; without it one is made.
    """
    h = F.xxhash64("doc_id", F.xxhash64("text"))
    row = F.col(ROW) if ROW in docs.columns else F.monotonically_increasing_id().alias(ROW)
    source = F.col("source").cast("string")
    skey = F.when(source.isNull(), F.lit("-")).otherwise(F.concat(F.lit("+"), source))
    sizes = shared_table(docs.select(row, "doc_id", source.alias("source"), skey.alias("skey"), n_words(F.col("text")).alias("size"), h.alias("h")), "sizes")
    plan = shared_table(_planned(sizes, block, most, seed, weights), "plan")
    rows = shared_table(lookup(sizes.drop("source"), plan.select("skey", "sid", "buckets", "source_size", "target"), "skey", hot_keys(plan, "skey")).drop("skey"), "rows")
    drop_table(sizes)
    total = plan.agg(F.coalesce(F.sum("slots"), F.lit(0))).first()[0]
    shards = max(1, -(-total // SHARD_SLOTS))
    n = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    whole = plan.where("slots > 0").withColumn("place", F.lit(0).cast("long")).withColumn("first", F.lit(0).cast("long")).withColumn("many", F.col("slots")).repartition(n, "sid")
    groups = _dealt(whole, shards, seed, False).repartition(n, "sid", "place")
    slots = _dealt(groups, shards, seed, True).withColumn("slot", F.explode(F.sequence(F.col("first"), F.col("first") + F.col("many") - 1)))
    turn, place = F.floor(F.col("slot") / F.col("per")), F.pmod("slot", "per")
    at = F.when(place < F.col("full"), _permuted(place, F.col("full"), F.col("key") * 16 + turn)).otherwise(F.col("full"))
    size = F.when(place < F.col("full"), F.lit(block).cast("long")).otherwise(F.col("tail"))
    last = (F.col("slot") == F.col("slots") - 1) & (F.col("cut") > 0)
    slots = slots.select(F.col("place").alias("shard"), "slot", "sid", turn.alias("pass"), at.alias("block"), F.when(last, F.col("cut")).otherwise(size).alias("words"))
    return Mix(rows, slots, block)


def _numbered(rows: DataFrame) -> DataFrame:
    """``rows`` with ``ord``: 0, and a running number among equal rows where there are very many."""
    hot = hot_keys(rows.groupBy("h").agg(F.count("*").alias("n")), "h")
    if not hot:
        return rows.withColumn("ord", F.lit(0).cast("long"))
    named = F.broadcast(rows.sparkSession.createDataFrame([(k,) for k in hot], "h bigint"))
    # the upper bits of a row's key tell which part of the table it was read from
    many = rows.join(named, "h", "left_semi").withColumn("part", F.shiftright(ROW, 33))
    ahead = Window.partitionBy("h").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    parts = many.groupBy("h", "part").agg(F.count("*").alias("n")).withColumn("ahead", F.coalesce(F.sum("n").over(ahead), F.lit(0))).drop("n")
    inside = F.row_number().over(Window.partitionBy("h", "part").orderBy(ROW)) - 1
    many = many.withColumn("inside", inside).join(parts, ["h", "part"]).withColumn("ord", (F.col("ahead") + F.col("inside")).cast("long")).drop("part", "ahead", "inside")
    return rows.join(named, "h", "left_anti").withColumn("ord", F.lit(0).cast("long")).unionByName(many)


def _placed(m: Mix) -> DataFrame:
    """Rows with words, and the offset of their first word in the source's run."""
    keyed = _numbered(m.rows.where("size > 0"))
    keyed = keyed.withColumn("bucket", F.pmod(F.xxhash64("h", F.floor(F.col("ord") / 64)), "buckets")).withColumn("stack", F.floor(F.col("bucket") / BUCKET_GROUP))
    cells = keyed.groupBy("sid", "stack", "bucket").agg(F.sum("size").alias("held"))
    ahead = lambda *keys: Window.partitionBy(*keys[:-1]).orderBy(keys[-1]).rowsBetween(Window.unboundedPreceding, -1)
    stacks = cells.groupBy("sid", "stack").agg(F.sum("held").alias("held")).select("sid", "stack", F.coalesce(F.sum("held").over(ahead("sid", "stack")), F.lit(0)).alias("base"))
    cells = cells.join(stacks, ["sid", "stack"]).select("sid", "bucket", (F.col("base") + F.coalesce(F.sum("held").over(ahead("sid", "stack", "bucket")), F.lit(0))).alias("base"))
    run = Window.partitionBy("sid", "bucket").orderBy("h", "ord", "doc_id", "size", ROW).rowsBetween(Window.unboundedPreceding, 0)
    return keyed.join(cells, ["sid", "bucket"]).withColumn("at", F.col("base") + F.sum("size").over(run) - F.col("size"))


def _pieces(m: Mix) -> DataFrame:
    """A row for each document and block: the block's words [lo, hi) that the document gives."""
    b = F.explode(F.sequence(F.floor(F.col("at") / m.block), F.floor((F.col("at") + F.col("size") - 1) / m.block)))
    placed = _placed(m).select(ROW, "doc_id", "sid", "source_size", "target", "size", "at", b.alias("block"))
    lo = F.greatest(F.col("at") - F.col("block") * m.block, F.lit(0))
    hi = F.least(F.col("at") + F.col("size") - F.col("block") * m.block, F.lit(m.block))
    return placed.withColumn("lo", lo).withColumn("hi", hi)


def _takes(m: Mix) -> DataFrame:
    """(sid, block, takes): words that each pass takes of a block, from its start."""
    return m.slots.groupBy("sid", "block").agg(F.collect_list("words").alias("takes"))  # at most `most` entries


def taken(m: Mix) -> DataFrame:
    """(doc_id, size, source_size, target, taken) of every row."""
    got = F.aggregate("takes", F.lit(0).cast("long"), lambda s, w: s + F.greatest(F.lit(0).cast("long"), F.least("hi", w) - F.col("lo")))
    own = _pieces(m).join(_takes(m).hint("merge"), ["sid", "block"], "left").withColumn("got", F.coalesce(got, F.lit(0)))
    full = own.groupBy("sid", "at", "doc_id", "size", "source_size", "target").agg(F.sum("got").alias("taken"))
    cols = ["doc_id", "size", "source_size", "target", "taken"]
    return full.select(*cols).unionByName(m.rows.where("size = 0").withColumn("taken", F.lit(0).cast("long")).select(*cols))


def _cut(text: str, runs: list[dict], size: int) -> str | None:
    """The given runs of words of a text, a line each; nothing where that is the whole text."""
    spans: list[list[int]] = []
    for r in runs:
        if spans and spans[-1][1] == r["a"]:
            spans[-1][1] = r["b"]
        else:
            spans.append([r["a"], r["b"]])
    if spans == [[0, size]]:
        return None
    buf, offsets = T.flat(pa.array([text]))
    starts, ends = T.word_spans(buf, offsets)
    raw = buf.tobytes()
    return b"\n".join(raw[starts[a] : ends[b - 1]] for a, b in spans).decode()


def mixed_documents(docs: DataFrame, block: int = 256, seed: int = 7) -> DataFrame:
    """The mix as rows of ``docs``: a row for each pass that takes words of a document, with those words.

    A document taken whole keeps its text as it is; of one taken in part the taken runs of words stay,
    a line each, and n_chars is set anew.  Rows are told apart by a key that is written with them once, so
    null ids, repeated ids and wholly repeated rows each give their own words.
    """
    names = docs.columns
    docs = shared_table(docs.withColumn(ROW, F.monotonically_increasing_id()), "keyed")
    m = mix(docs, block, seed=seed)
    own = _pieces(m).join(m.slots.select("sid", "block", "pass", "words").hint("merge"), ["sid", "block"])
    own = own.withColumn("to", F.least("hi", "words")).where("to > lo")
    start = F.col("block") * m.block - F.col("at")
    runs = own.groupBy(ROW, "pass").agg(F.array_sort(F.collect_list(F.struct((start + F.col("lo")).alias("a"), (start + F.col("to")).alias("b")))).alias("_mix_runs"), F.max("size").alias("_mix_size"))

    def cut(it: Iterator[tuple[pa.Array, pa.Array, pa.Array]]) -> Iterator[pa.Array]:
        for texts, spans, sizes in it:
            parts = [pa.array([], pa.string())]
            for a, b, part in T.slices(texts):
                parts.append(pa.array([_cut(t or "", r, n) for t, r, n in zip(part.to_pylist(), spans.slice(a, b - a).to_pylist(), sizes.slice(a, b - a).to_pylist(), strict=True)], pa.string()))
            yield pa.concat_arrays(parts)

    some = F.arrow_udf(cut, "string", F.ArrowUDFType.SCALAR_ITER)(F.col("text").cast("string"), "_mix_runs", "_mix_size")
    joined = docs.join(runs.drop("pass"), ROW).withColumn("_mix_text", some)
    kind = {f.name: f.dataType for f in docs.schema}
    text = F.coalesce("_mix_text", F.col("text").cast("string"))
    made = {"text": text.alias("text"), "n_chars": F.length(text).cast(kind.get("n_chars", "long")).alias("n_chars")}
    return joined.select(*[made.get(c, F.col(f"`{c}`")) for c in names])


def as_query(docs: DataFrame) -> DataFrame:
    """The digest columns of the registered query."""
    return taken(mix(docs))
