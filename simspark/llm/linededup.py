"""Removal of lines that many documents share, with a sharded minimal perfect hash as the index.

1. Every document gives each of its distinct line keys once, as two independent 64-bit hashes; the pairs
   are counted with partial aggregation.  2. Pairs that reach ``min_docs`` are dealt to shards by the
   leading bits of the first hash, and each shard becomes a minimal perfect hash (levels of bit arrays)
   that numbers its first hashes without gaps, a fingerprint array (the second hashes) and a count array.
   Rarer keys can never cause a drop, so they are left out; the fingerprints turn them away.  Of frequent
   keys that share a first hash all but one stand in a small table beside the arrays.  3. Documents probe
   the arrays; lines are never joined.  Only texts are sent to Python, and only changed ones come back.

The arrays of one probing pass are sent to the executors, and their number is checked: more than
``pass_keys`` frequent lines are probed in several passes over groups of shards.

A line's key is the line without ASCII white space at both ends and with A-Z lower-cased.  Blank keys
never leave.  Null or empty text is one empty line.  Rows that repeat a doc_id are documents of their
own.  An empty table gives an empty result; other columns pass through untouched.
"""

from __future__ import annotations

import hashlib
import pickle
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from simspark.llm import textbytes as T
from simspark.llm._io import column, drop_table, shared_table

#: Frequent lines that the arrays of one pass hold at most: 13 bytes each, 52 MB.
PASS_KEYS = 4_000_000
#: Seed of the second hash of a line.
SECOND = 1_000_003


def _line_keys(part: pa.Array) -> tuple[np.ndarray, ...]:
    """Bytes, line starts, line ends, owners, both hashes of each key, whether the key is blank."""
    buf, offsets = T.flat(part)
    starts, ends, owner = T.line_spans(buf, offsets)
    lo, hi = T.stripped(buf, starts, ends)
    low = T.lowered(buf)
    return buf, starts, ends, owner, T.xxh64(low, lo, hi), T.xxh64(low, lo, hi, SECOND), hi == lo


def line_counts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(h, g, n): documents that hold each line key, given by its two hashes."""

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for _, _, part in T.slices(column(batch, "text")):
                _, _, _, owner, h, g, blank = _line_keys(part)
                order = np.lexsort((owner[~blank], g[~blank], h[~blank]))
                h, g, doc = h[~blank][order], g[~blank][order], owner[~blank][order]
                new = np.ones(len(h), bool)
                new[1:] = (h[1:] != h[:-1]) | (g[1:] != g[:-1])
                first = new.copy()
                first[1:] |= doc[1:] != doc[:-1]
                heads = np.flatnonzero(new)
                counts = np.add.reduceat(first.astype(np.int64), heads) if len(heads) else np.zeros(0, np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(h[heads].view(np.int64)), pa.array(g[heads].view(np.int64)), pa.array(counts)], names=["h", "g", "n"])

    return docs.select(F.col(text_col).cast("string").alias("text")).mapInArrow(run, "h bigint, g bigint, n bigint").groupBy("h", "g").agg(F.sum("n").alias("n"))


class PerfectHash:
    """Numbers n distinct hashes 0..n-1 without storing them: per level, the bits hit exactly once."""

    def __init__(self, keys: np.ndarray, roomy: float = 2.0):
        self.levels: list[tuple[int, np.ndarray, np.ndarray]] = []  # bits, packed bits, set bits before each byte
        self.slots = 0
        while len(keys):
            bits = max(64, int(roomy * len(keys)) // 64 * 64 + 64)
            at = (T.mixed(keys, len(self.levels) + 1) % np.uint64(bits)).astype(np.int64)
            alone = np.bincount(at, minlength=bits) == 1
            packed = np.packbits(alone, bitorder="little")
            before = np.concatenate([[0], np.cumsum(np.bitwise_count(packed), dtype=np.int64)])[:-1].astype(np.uint32)
            self.levels.append((bits, packed, before + np.uint32(self.slots)))
            self.slots += int(alone.sum())
            keys = keys[~alone[at]]

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        """The number of each key; -1 or any number for a key that was not given."""
        out = np.full(len(keys), -1, np.int64)
        left = np.arange(len(keys))
        for level, (bits, packed, before) in enumerate(self.levels):
            at = (T.mixed(keys[left], level + 1) % np.uint64(bits)).astype(np.int64)
            byte, bit = packed[at >> 3], (at & 7).astype(np.uint8)
            hit = (byte >> bit) & 1 == 1
            lower = np.bitwise_count(byte & ((np.uint8(1) << bit) - np.uint8(1)))
            out[left[hit]] = before[at[hit] >> 3].astype(np.int64) + lower[hit]
            left = left[~hit]
            if not len(left):
                break
        return out


class LineIndex:
    """Shards of (perfect hash, fingerprints, counts, further keys); a key's shard is given by its leading bits."""

    def __init__(self, shards: dict[int, tuple], shard_bits: int):
        self.shard_bits, self.shards = shard_bits, shards

    @staticmethod
    def shard(keys: np.ndarray, second: np.ndarray, counts: np.ndarray) -> tuple:
        keys, at = np.unique(keys, return_index=True)
        more = np.setdiff1d(np.arange(len(second)), at)  # keys whose first hash is taken
        phf = PerfectHash(keys)
        slot = phf(keys)
        prints, many = np.zeros(len(keys), np.uint64), np.zeros(len(keys), np.uint32)
        prints[slot], many[slot] = second[at], np.minimum(counts[at], 0xFFFFFFFF)
        return phf, prints, many, {int(second[k]): int(counts[k]) for k in more}

    def counts(self, keys: np.ndarray, second: np.ndarray) -> np.ndarray:
        """Documents of each key, 0 for a key that is not held."""
        out = np.zeros(len(keys), np.int64)
        if not self.shards or not len(keys):
            return out
        shard = (keys >> np.uint64(64 - self.shard_bits)).astype(np.int64) if self.shard_bits else np.zeros(len(keys), np.int64)
        order = np.argsort(shard, kind="stable")
        cut = np.flatnonzero(np.r_[True, np.diff(shard[order]) > 0])
        for i in np.split(order, cut[1:]):
            if held := self.shards.get(int(shard[i[0]])):
                phf, prints, many, more = held
                slot = phf(keys[i])
                ok = (slot >= 0) & (prints[slot] == second[i])
                out[i[ok]] = many[slot[ok]]
                for k in i[~ok] if more else ():
                    out[k] = more.get(int(second[k]), 0)
        return out


def _built(rows: pa.Table) -> pa.Table:
    """One shard's arrays, as bytes."""
    made = LineIndex.shard(rows.column("h").to_numpy().view(np.uint64), rows.column("g").to_numpy().view(np.uint64), rows.column("n").to_numpy())
    return pa.table({"shard": rows.column("shard").slice(0, 1), "arrays": pa.array([pickle.dumps(made)], pa.binary())})


def _indexes(counts: DataFrame, min_docs: int, pass_keys: int, shard_keys: int = 65_536) -> Iterator[tuple[LineIndex, bool]]:
    """Indexes over the frequent hashes, one at a time, and whether it is the last; each holds about ``pass_keys`` at most."""
    frequent = shared_table(counts.where(F.col("n") >= min_docs), "lines")
    total = frequent.count()
    bits = max(0, int(np.ceil(np.log2(max(1, total / min(shard_keys, max(1, pass_keys // 2)))))))
    passes = max(1, -(-total // max(1, pass_keys // 2))) if total > pass_keys else 1
    shard = F.shiftrightunsigned("h", 64 - bits) if bits else F.lit(0).cast("long")
    per = -(-(1 << bits) // passes)
    built = shared_table(frequent.withColumn("shard", shard).groupBy("shard").applyInArrow(_built, "shard bigint, arrays binary"), "index")
    drop_table(frequent)
    for p in range(0, 1 << bits, per):
        rows = built.where(F.col("shard").between(p, p + per - 1)).collect()  # about pass_keys entries
        if p + per >= 1 << bits:
            drop_table(built)
        yield LineIndex({r["shard"]: pickle.loads(r["arrays"]) for r in rows}, bits), p + per >= 1 << bits


def _kept(part: pa.Array, index: LineIndex, min_docs: int) -> tuple[list[bytes | None], np.ndarray, np.ndarray, Callable[[int], bytes]]:
    """What is left of each text that loses lines, lines, dropped lines, and a reader of whole texts."""
    buf, starts, ends, owner, h, g, blank = _line_keys(part)
    drop = (index.counts(h, g) >= min_docs) & ~blank
    n = len(part)
    lines, dropped = np.bincount(owner, minlength=n), np.bincount(owner[drop], minlength=n)
    raw, first = memoryview(np.ascontiguousarray(buf)), np.cumsum(lines) - lines
    left: list[bytes | None] = [None] * n
    for d in np.flatnonzero(dropped):
        left[d] = b"\n".join(raw[starts[k] : ends[k]] for k in range(first[d], first[d] + lines[d]) if not drop[k])
    return left, lines, dropped, lambda d: raw[starts[first[d]] : ends[first[d] + lines[d] - 1]]


def _probe(held, min_docs: int, digest: bool) -> Callable[[Column], Column]:
    """A column function: lines, dropped lines, and the text where it changed or the digest of it."""
    kind = pa.struct([("n_lines", pa.int64()), ("n_dropped", pa.int64()), ("made", pa.string())])

    def probe(it: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for texts in it:
            parts = []
            for _, _, part in T.slices(texts):
                left, lines, dropped, whole = _kept(part, held.value, min_docs)
                made = [hashlib.sha256(whole(d) if t is None else t).hexdigest() for d, t in enumerate(left)] if digest else pa.array(left, pa.binary()).cast(pa.string())
                parts.append(pa.StructArray.from_arrays([pa.array(lines), pa.array(dropped), pa.array(made, pa.string())], fields=list(kind)))
            yield pa.concat_arrays(parts) if parts else pa.array([], kind)

    return F.arrow_udf(probe, "n_lines bigint, n_dropped bigint, made string", F.ArrowUDFType.SCALAR_ITER)


def dedup_lines(docs: DataFrame, text_col: str = "text", min_docs: int = 10, pass_keys: int = PASS_KEYS, digest: bool = False) -> DataFrame:
    """``docs`` with shared lines taken out of ``text_col`` and columns n_lines and n_dropped added.

    With ``digest`` the text itself is replaced by ``kept_sha256``.  A null text becomes empty.  Columns of
    these three names that ``docs`` has already make way.
    """
    taken = {"n_lines", "n_dropped", "kept_sha256"} - {text_col.lower()}
    docs = docs.drop(*[c for c in docs.columns if c.lower() in taken])
    others = [c for c in docs.columns if c != text_col]
    before, stored = [F.lit(None).cast("long").alias("n_lines"), F.lit(0).cast("long").alias("n_dropped")], None
    for index, last in _indexes(line_counts(docs, text_col), min_docs, pass_keys):
        held = docs.sparkSession.sparkContext.broadcast(index)
        hashed = digest and last
        text = F.col(text_col).cast("string")
        found = docs.select(*others, text.alias(text_col), *before, _probe(held, min_docs, hashed)(text).alias("_found"))
        made = F.col("_found.made")
        out = made.alias("kept_sha256") if hashed else F.coalesce(made, text, F.lit("")).alias(text_col)
        docs = found.select(*others, out, F.coalesce("n_lines", "_found.n_lines").alias("n_lines"), (F.col("n_dropped") + F.col("_found.n_dropped")).alias("n_dropped"))
        before = ["n_lines", "n_dropped"]
        if not last:
            docs, old = shared_table(docs, "dedup"), stored
            stored = docs
            if old is not None:
                drop_table(old)
    return docs


def as_query(docs: DataFrame) -> DataFrame:
    """The digest columns of the registered query."""
    return dedup_lines(docs.select("doc_id", "text"), digest=True).select("doc_id", "n_lines", "n_dropped", "kept_sha256")
