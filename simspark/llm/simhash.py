"""Near-duplicates by 64-bit similarity fingerprints and a self-join of a binary trie.

A fingerprint has a bit set where more than half of the hashes of a text's word shingles have it set.
Two texts are linked when their fingerprints differ in few bits.  The links are found by walking pairs
of trie nodes together from the root, adding up the bits in which their paths differ, and leaving a pair
as soon as the sum is over the error budget.

Distribution.  With a budget of k bits, two linked fingerprints agree on one of k+1 equal blocks of
bits.  So the walk runs over k+1 tries, the t-th over fingerprints rotated to have block t in front, and
there only pairs of a node at the depth of one block *with itself* need to be entered.  These sub-tries
are independent units of work.  Equal fingerprints are one leaf, so copies cost nothing.  A sub-trie
with more leaves than ``split`` is cut into parts, and every pair of parts is a unit.  Each unit returns
only a spanning forest of its links, and a distributed contraction joins the forests.

Edge cases: null or blank text has fingerprint zero and is linked like any other; a text of fewer words
than a shingle is one shingle; repeated rows and null ids get a row each; an empty table gives an empty
result; other columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simspark.llm import textbytes as T
from simspark.llm._io import batches, column, drop_table, hot_keys, lookup, shared_table
from simspark.llm.components import connected, labels

BITS = 64
_LANES = np.uint64(0x0101010101010101)


def fingerprint_array(texts: pa.Array, shingle: int = 3, seed: int = 42) -> np.ndarray:
    """One unsigned fingerprint for each text."""
    out = [np.zeros(0, np.uint64)]
    for _, _, part in T.slices(texts):
        buf, offsets = T.flat(part)
        n = len(part)
        line, starts, ends, owner = T.spaced(buf, offsets)
        words = np.bincount(owner, minlength=n)
        first = np.cumsum(words) - words
        many = np.where(words == 0, 0, np.maximum(words - shingle + 1, 1))
        whose = np.repeat(np.arange(n), many)
        begin = np.cumsum(many) - many
        place = np.arange(len(whose)) - begin[whose]
        head = first[whose] + place
        tail = np.minimum(head + shingle - 1, first[whose] + words[whose] - 1)
        h = T.xxh64(line, starts[head], ends[tail], seed)
        out.append(_majority(h, whose, place, many))
    return np.concatenate(out)


def _majority(h: np.ndarray, whose: np.ndarray, place: np.ndarray, many: np.ndarray) -> np.ndarray:
    """Bits set in over half of each text's hashes: eight one-byte counters are summed at a time."""
    ones = np.zeros((len(many), BITS), np.int64)
    if len(h):
        cuts = np.flatnonzero(place % 255 == 0)
        heads = np.flatnonzero(place[cuts] == 0)
        docs = whose[cuts[heads]]
        for phase in range(8):
            lanes = np.add.reduceat((h >> np.uint64(phase)) & _LANES, cuts)
            counts = lanes.astype("<u8").view(np.uint8).reshape(-1, 8).astype(np.int64)
            ones[docs[:, None], np.arange(8) * 8 + phase] = np.add.reduceat(counts, heads, axis=0)
    return np.packbits(ones * 2 > many[:, None], axis=1, bitorder="little").view("<u8")[:, 0].astype(np.uint64)


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3) -> DataFrame:
    """(doc_id, fp, h): fp holds the 64 bits as a signed long, h is a hash that tells texts of one id apart."""
    text = F.col(text_col).cast("string")
    src = docs.select(F.col(id_col).alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("h"))
    kind = src.schema["doc_id"].dataType
    from pyspark.sql.pandas.types import to_arrow_type

    schema = pa.schema([("doc_id", to_arrow_type(kind)), ("fp", pa.int64()), ("h", pa.int64())])
    work = lambda b: [{"doc_id": column(b, "doc_id"), "fp": fingerprint_array(column(b, "text"), shingle).view(np.int64), "h": column(b, "h")}]
    return src.mapInArrow(batches(work, schema), f"doc_id {kind.simpleString()}, fp bigint, h bigint")


def _popcount(x: np.ndarray) -> np.ndarray:
    return np.bitwise_count(x)


def trie_links(keys: np.ndarray, roots: list[tuple[np.ndarray, np.ndarray]], budget: int, depth: int, bits: int = BITS, most: int = 1 << 20, bucket: int = 16) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs of keys within ``budget`` bits, below the given pairs of trie nodes.

    ``keys`` is sorted inside every node; a node is a pair (low, high) of positions, and ``roots`` holds
    the two nodes of each pair as rows.  All keys below a root agree on the first ``depth`` bits.
    Node pairs with at most ``bucket`` key pairs are compared outright; those are leaves.
    """
    ones: dict[int, np.ndarray] = {}

    def split(node: np.ndarray, d: int) -> tuple[np.ndarray, np.ndarray]:
        if d not in ones:
            ones[d] = np.concatenate([[0], np.cumsum((keys >> np.uint64(bits - 1 - d)) & np.uint64(1), dtype=np.int64)])
        mid = node[:, 1] - (ones[d][node[:, 1]] - ones[d][node[:, 0]])
        return np.stack([node[:, 0], mid], 1), np.stack([mid, node[:, 1]], 1)

    a = np.concatenate([r[0] for r in roots]).reshape(-1, 2)
    b = np.concatenate([r[1] for r in roots]).reshape(-1, 2)
    stack = [(depth, a, b, np.zeros(len(a), np.int64))]
    while stack:
        d, a, b, err = stack.pop()
        if len(a) > most:
            stack += [(d, a[i : i + most // 2], b[i : i + most // 2], err[i : i + most // 2]) for i in range(0, len(a), most // 2)]
            continue
        sizes = (a[:, 1] - a[:, 0]) * (b[:, 1] - b[:, 0])
        leaf = (sizes <= bucket) if d < bits else np.ones(len(a), bool)
        if leaf.any():
            yield from _compared(keys, a[leaf], b[leaf], sizes[leaf], budget, most)
        a, b, err = a[~leaf], b[~leaf], err[~leaf]
        if not len(a):
            continue
        (a0, a1), (b0, b1) = split(a, d), split(b, d)
        same = (a == b).all(1)
        down = [(a0, b0, err, slice(None)), (a1, b1, err, slice(None)), (a0, b1, err + 1, slice(None)), (a1, b0, err + 1, ~same)]
        na, nb, ne = (np.concatenate([x[i][x[3]] for x in down]) for i in range(3))
        ok = (ne <= budget) & (na[:, 1] > na[:, 0]) & (nb[:, 1] > nb[:, 0])
        stack.append((d + 1, na[ok], nb[ok], ne[ok]))


def _compared(keys: np.ndarray, a: np.ndarray, b: np.ndarray, sizes: np.ndarray, budget: int, most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    ends = np.cumsum(sizes)
    at = 0
    while at < len(a):
        to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + most, "right")))
        row = np.repeat(np.arange(at, to), sizes[at:to])
        k = np.arange(len(row)) - np.repeat(np.cumsum(sizes[at:to]) - sizes[at:to], sizes[at:to])
        wide = (b[:, 1] - b[:, 0])[row]
        i, j = a[row, 0] + k // wide, b[row, 0] + k % wide
        near = (i != j) & (_popcount(keys[i] ^ keys[j]) <= budget)
        yield i[near], j[near]
        at = to


def _unit_links(budget: int, block: int):
    """mapInArrow function: rows (unit, part_a, part_b, mine, key) of whole units to forest edges (a, b)."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = [b for b in it if b.num_rows]
        if not got:
            return
        rows = pa.Table.from_batches(got)
        unit, second, turn, key = (rows.column(c).to_numpy() for c in ("unit", "second", "turn", "key"))
        key = key.view(np.uint64)
        order = np.lexsort((key, second, unit))
        unit, second, turn, key = unit[order], second[order], turn[order], key[order]
        new = np.ones(len(unit), bool)
        new[1:] = unit[1:] != unit[:-1]
        heads = np.append(np.flatnonzero(new), len(unit))
        low, high = heads[:-1], heads[1:]
        mid = low + np.add.reduceat(1 - second.astype(np.int64), low)
        own = np.stack([low, high], 1)
        left, right = np.stack([low, mid], 1), np.stack([mid, high], 1)
        whole = mid == high  # a unit of one part joins itself; one of two parts joins them with each other
        roots = [(np.where(whole[:, None], own, left), np.where(whole[:, None], own, right))]
        lab = None
        for i, j in trie_links(key, roots, budget, block):
            lab = labels(len(key), i, j, lab)
        if lab is None:
            return
        tied = np.flatnonzero(lab != np.arange(len(key)))
        back = lambda k: ((key[k] >> (turn[k] * block).astype(np.uint64)) | np.where(turn[k] > 0, key[k] << ((BITS - turn[k] * block) % BITS).astype(np.uint64), np.uint64(0))).view(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(back(tied)), pa.array(back(lab[tied]))], schema=schema)

    return run


def links(prints: DataFrame, budget: int = 3, split: int = 20_000) -> DataFrame:
    """Spanning-forest edges (a, b) among distinct fingerprints (column fp) of at most ``budget`` differing bits."""
    turns = budget + 1
    block = BITS // turns
    # rotated left by t blocks, so that block t leads
    rotated = [F.struct(F.lit(t).cast("long").alias("turn"), (F.col("fp") if t == 0 else F.shiftleft("fp", t * block).bitwiseOR(F.shiftrightunsigned("fp", BITS - t * block))).alias("key")) for t in range(turns)]
    leaves = prints.select(F.explode(F.array(*rotated)).alias("r")).select("r.turn", "r.key", (F.shiftrightunsigned("r.key", BITS - block) * turns + F.col("r.turn")).alias("node"))
    hot = leaves.groupBy("node").count().where(F.col("count") > split).select("node", F.ceil(F.col("count") / split).cast("int").alias("parts"))
    hot = shared_table(hot, "hot")
    if hot.isEmpty():
        units = leaves.select(F.col("node").alias("unit"), F.lit(0).alias("second"), "turn", "key")
    else:
        dealt = leaves.join(hot, "node", "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
        part = F.pmod(F.xxhash64("key"), F.col("parts")).cast("int")
        pairs = F.transform(F.sequence(F.lit(0), F.col("parts") - 1), lambda o: F.struct(F.least("part", o).alias("p"), F.greatest("part", o).alias("q")))
        units = dealt.withColumn("part", part).withColumn("w", F.explode(pairs)).select(F.xxhash64("node", "w.p", "w.q").alias("unit"), ((F.col("part") != F.col("w.p"))).cast("int").alias("second"), "turn", "key")
    n = int(prints.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return units.repartition(n, "unit").mapInArrow(_unit_links(budget, block), "a bigint, b bigint").distinct()


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3, budget: int = 3, split: int = 20_000) -> DataFrame:
    """(doc_id, fp, h, root, component_id): the least id that is reachable over links, for every row.

    ``root`` names the component by its least fingerprint, also where all its ids are null.  Fingerprints
    of very many rows and components of very many fingerprints are looked up without a shuffle.
    """
    rows = shared_table(fingerprints(docs, id_col, text_col, shingle), "prints")
    each = shared_table(rows.groupBy("fp").agg(F.min("doc_id").alias("least_id"), F.count("*").alias("n")), "each")
    tied = connected(links(each, budget, split))
    rooted = each.join(tied.select(F.col("a").alias("fp"), F.col("b").alias("root")), "fp", "left").select("fp", "least_id", "n", F.coalesce("root", "fp").alias("root"))
    rooted = shared_table(rooted, "roots")
    best = shared_table(rooted.groupBy("root").agg(F.min("least_id").alias("best"), F.count("*").alias("prints")), "best")
    settled = lookup(rooted, best.select("root", F.col("best").alias("component_id")), "root", hot_keys(best, "root", "prints"))
    settled = shared_table(settled.select("fp", "n", "root", "component_id"), "settled")
    for t in (each, tied, rooted, best):
        drop_table(t)
    return lookup(rows, settled.drop("n"), "fp", hot_keys(settled, "fp")).select("doc_id", "fp", "h", "root", "component_id")


def one_of_each(docs: DataFrame, budget: int = 3) -> DataFrame:
    """One row of ``docs`` for each component: one with the component's least doc_id.

    What goes is sent as (id, text hash) pairs, not what stays.  Of rows that repeat an id inside a component,
    the one with the least text hash stays; of wholly repeated rows, any one.
    """
    found = shared_table(near_duplicates(docs, budget=budget), "components")
    least = F.col("doc_id").eqNullSafe(F.col("component_id"))
    twice = shared_table(found.where(least).groupBy("root").agg(F.count("*").alias("n"), F.min("h").alias("first")).where("n > 1"), "twice")
    if twice.isEmpty():  # each component has one row with its least id
        judged = found.where(~least).groupBy("doc_id", "h").agg(F.lit(False).alias("stays"), F.count("*").alias("n"))
    else:
        first = found.join(twice.drop("n"), "root", "left")
        staying = least & (F.col("first").isNull() | (F.col("h") == F.col("first")))
        judged = shared_table(first.groupBy("doc_id", "h").agg(F.max(staying).alias("stays"), F.count("*").alias("n")), "judged")
    text_hash = F.xxhash64(docs["text"].cast("string"))

    def same(t: DataFrame):
        return docs["doc_id"].eqNullSafe(t["id"]) & (text_hash == t["th"])

    pick = lambda where: judged.where(where).select(F.col("doc_id").alias("id"), F.col("h").alias("th"))
    gone, again = pick("not stays"), pick("stays and n > 1")
    kept = docs.join(gone, same(gone), "left_anti")
    if twice.isEmpty() or again.isEmpty():
        return kept
    return kept.join(again, same(again), "left_anti").unionByName(docs.join(again, same(again), "left_semi").dropDuplicates(["doc_id", "text"]))


def as_query(docs: DataFrame) -> DataFrame:
    """The digest columns of the registered query."""
    found = near_duplicates(docs)
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
