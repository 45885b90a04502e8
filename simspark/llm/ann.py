"""Nearest neighbours by cosine with a hierarchical navigable small-world graph for each shard.

Vectors are dealt to cells by the nearest of up to ``CELLS`` centres, which a bounded sample gives, and a
cell of more than twice a shard's vectors is dealt to several shards by a hash of the id.  A shard holds
about the root of 40 times the number of vectors, from ``SHARD`` to ``MOST_SHARD``.  Each shard builds its
graph in one task, by insertion: levels by a geometric draw; on each level, from the top one down, nodes
come in batches that search the graph so far for their candidates (and meet their own batch), of which
those stay that are nearer to the node than to a neighbour already kept; edges go both ways, and a node
with too many is pruned in the same way.  The graph is stored as flat neighbour arrays, one row for each
shard, in the shared folder.

Queries are sent to the shards of their nearest cells, not graphs to all queries: how many cells are asked
is measured on ``PROBED`` sample queries, whose exact neighbours one scan finds, so that a share ``REACH``
of these lies in the cells asked.  A shard's queries are answered in blocks, searching from the top level
down with a beam, and the shards' results are merged by rank.  Final scores are computed in double
precision on the original vectors.  Shuffles grow with the table and with the queries times the cells asked.

Equal vectors are one node, which holds its k+1 smallest ids: ties go to smaller ids, so further ids of
the same vector can never be among a query's k nearest.  Work per task is bounded by the shard's size
and the block of queries, whatever the data.

Edge cases: vectors that are null, empty, zero, or hold null or non-finite components take no part;
rows with a null id neither; vectors meet only those of their own length; repeated rows of an id and
vector count once; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from simspark.llm._io import drop_table, shared_table

SHARD, MOST_SHARD, QUERY_BLOCK, ASKED = 4096, 16_384, 4096, 512
LINKS, CANDIDATES, BEAM = 24, 64, 96
CELLS, CELL_SAMPLE, PROBED, REACH = 1024, 32_768, 64, 0.985


def _unit(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(1, keepdims=True)
    return (x / np.linalg.norm(x, axis=1, keepdims=True)).astype(np.float32)


def _spread(unit: np.ndarray, ids: np.ndarray, sims: np.ndarray, keep: int) -> np.ndarray:
    """Which candidates (-1: none) of each row stay: best first, those nearer to the row than to one that stays; and the very nearest."""
    order = np.argsort(-sims, axis=1, kind="stable")
    ids, sims = np.take_along_axis(ids, order, 1), np.take_along_axis(sims, order, 1)
    v = unit[np.maximum(ids, 0)]
    among = v @ v.transpose(0, 2, 1)
    block = np.full(ids.shape, -2, np.float32)  # nearest kept neighbour of each candidate
    chosen = np.zeros(ids.shape, bool)
    for j in range(ids.shape[1]):
        ok = (ids[:, j] >= 0) & (sims[:, j] > block[:, j]) & (chosen.sum(1) < keep)
        chosen[:, j] = ok
        block[ok] = np.maximum(block[ok], among[ok, j])
    chosen[:, : max(1, keep // 2)] |= ids[:, : max(1, keep // 2)] >= 0
    out = np.zeros(ids.shape, bool)
    np.put_along_axis(out, order, chosen, 1)
    return out


class Graph:
    """Levels, each with its nodes and a neighbour array padded with -1."""

    def __init__(self, unit: np.ndarray, levels: list[tuple[np.ndarray, np.ndarray]]):
        self.unit, self.levels = unit, levels

    @classmethod
    def build(cls, unit: np.ndarray, links: int = LINKS, candidates: int = CANDIDATES, seed: int = 1, batch: int = 256) -> Graph:
        n = len(unit)
        level = np.floor(-np.log(1 - np.random.default_rng(seed).random(n)) / np.log(links)).astype(int)
        order = np.argsort(-level, kind="stable")  # nodes of higher levels go in first, so that every entry point is there
        g = cls(unit, [])
        for top in range(int(level.max()) if n else -1, -1, -1):
            nodes = order[: int((level >= top).sum())]
            g.levels.insert(0, (nodes, g._inserted(nodes, links * 2 if top == 0 else links, candidates, batch)))
        return g

    def _inserted(self, nodes: np.ndarray, most: int, candidates: int, batch: int) -> np.ndarray:
        """Neighbours of the nodes of a new lowest level, inserted in order; the levels above are finished."""
        unit, n = self.unit, len(nodes)
        room = most + 32
        ids, sims, degree = np.full((n, room), -1, np.int64), np.full((n, room), -9, np.float32), np.zeros(n, np.int64)
        row = np.full(len(unit), -1, np.int64)
        row[nodes] = np.arange(n)
        at = 0
        while at < n:
            to = min(n, at + (32 if at == 0 else max(32, min(batch, at // 2))))
            q = unit[nodes[at:to]]
            own = q @ q.T
            np.fill_diagonal(own, -9)
            mates = np.argsort(-own, axis=1, kind="stable")[:, : min(candidates // 2, to - at - 1)]
            found, near = nodes[at:to][mates], np.take_along_axis(own, mates, 1)
            if at:
                start = self.search(q, 16, 8)[:, :8] if self.levels else np.tile(nodes[: min(8, at)], (to - at, 1))
                start = np.where((start >= 0) & (row[start] >= 0) & (row[start] < at), start, nodes[0])
                start[:, 1:][np.sort(start, axis=1)[:, 1:] == np.sort(start, axis=1)[:, :-1]] = -1
                start[:, 0] = nodes[0]
                got = self._beam(q, start, ids, row, min(candidates, at), 8)
                score = np.where(got < 0, -9, np.einsum("qd,qkd->qk", q, unit[np.maximum(got, 0)])).astype(np.float32)
                found, near = np.concatenate([found, got], 1), np.concatenate([near, score], 1)
            stay = _spread(unit, found, near, most // 2)
            i, j = np.nonzero(stay & (found >= 0))
            src, dst, sim = i + at, row[found[i, j]], near[i, j]
            self._link(ids, sims, degree, nodes, np.concatenate([src, dst]), np.concatenate([dst, src]), np.tile(sim, 2), most)
            at = to
        return ids[:, : max(1, int(degree.max()) if n else 1)].astype(np.int32)

    def _link(self, ids, sims, degree, nodes, src, dst, sim, most: int) -> None:
        """Add edges between rows; rows that are over ``most`` edges then are pruned."""
        _, one = np.unique(src * len(nodes) + dst, return_index=True)
        src, dst, sim = src[one], dst[one], sim[one]
        held = (ids[src] == nodes[dst][:, None]).any(1)
        src, dst, sim = src[~held], dst[~held], sim[~held]
        order = np.lexsort((-sim, src))
        src, dst, sim = src[order], dst[order], sim[order]
        place = degree[src] + np.arange(len(src)) - np.searchsorted(src, src)
        ok = place < ids.shape[1]
        src, dst, sim, place = src[ok], dst[ok], sim[ok], place[ok]
        ids[src, place], sims[src, place] = nodes[dst], sim
        np.add.at(degree, src, 1)
        over = np.flatnonzero(degree > most)
        for k in range(0, len(over), 512):
            r = over[k : k + 512]
            keep = _spread(self.unit, ids[r], sims[r], most * 3 // 4)
            rank = np.argsort(~keep, axis=1, kind="stable")
            new_ids, new_sims = np.take_along_axis(ids[r], rank, 1), np.take_along_axis(sims[r], rank, 1)
            n = keep.sum(1)
            gone = np.arange(ids.shape[1]) >= n[:, None]
            new_ids[gone], new_sims[gone] = -1, -9
            ids[r], sims[r], degree[r] = new_ids, new_sims, n

    def search(self, q: np.ndarray, beam: int = BEAM, entries: int = 8, wide: int = 4) -> np.ndarray:
        """Node numbers of the beam of each query, best first; -1 where there are fewer."""
        n = len(self.unit)
        row = np.full(n, -1, np.int64)
        start = None
        for top in range(len(self.levels) - 1, -1, -1):
            nodes, table = self.levels[top]
            row[nodes] = np.arange(len(nodes))
            size = min(beam if top == 0 else max(entries, 16), len(nodes))
            first = np.tile(nodes[: min(size, entries)], (len(q), 1)) if start is None else start
            start = self._beam(q, first, table, row, size)[:, : entries if top else None]
        return start if start is not None else np.zeros((len(q), 0), np.int64)

    def _beam(self, q: np.ndarray, first: np.ndarray, table: np.ndarray, row: np.ndarray, size: int, wide: int = 4) -> np.ndarray:
        m, n = len(q), len(self.unit)
        seen = np.zeros((m, n + 1), bool)
        seen[:, n] = True
        at = np.arange(m)[:, None]
        ids = np.where(first < 0, n, first)
        sims = np.where(ids == n, -9.0, np.einsum("qd,qkd->qk", q, self.unit[np.minimum(ids, n - 1)])).astype(np.float32)
        seen[at, ids] = True
        open_ = ids < n
        live = np.arange(m)
        while len(live):
            s = np.where(open_[live], sims[live], -9)
            w = min(wide, s.shape[1])
            pick = np.argpartition(-s, w - 1, axis=1)[:, :w]
            ok = np.take_along_axis(s, pick, 1) > -9
            live, pick, ok = live[ok.any(1)], pick[ok.any(1)], ok[ok.any(1)]
            if not len(live):
                break
            r = live[:, None]
            from_ = ids[r, pick]
            open_[r, pick] = False
            new = table[row[np.minimum(from_, n - 1)]].reshape(len(live), -1).astype(np.int64)
            new = np.where(np.repeat(ok, table.shape[1], 1) & (new >= 0), new, n)
            new = np.sort(new, axis=1)
            new[:, 1:][new[:, 1:] == new[:, :-1]] = n
            new = np.where(seen[r, new], n, new)
            seen[r, new] = True
            near = np.einsum("qd,qkd->qk", q[live], self.unit[np.minimum(new, n - 1)])
            near = np.where(new == n, -9, near)
            all_s, all_i = np.concatenate([sims[live], near], 1), np.concatenate([ids[live], new], 1)
            all_o = np.concatenate([open_[live], new < n], 1)
            k = min(size, all_s.shape[1])
            best = np.argpartition(-all_s, k - 1, axis=1)[:, :k]
            if sims.shape[1] < k:
                grow = k - sims.shape[1]
                sims, ids, open_ = np.pad(sims, ((0, 0), (0, grow)), constant_values=-9), np.pad(ids, ((0, 0), (0, grow)), constant_values=n), np.pad(open_, ((0, 0), (0, grow)))
            sims[live, :k], ids[live, :k], open_[live, :k] = (np.take_along_axis(x, best, 1) for x in (all_s, all_i, all_o))
        order = np.argsort(-sims, axis=1, kind="stable")
        out = np.take_along_axis(ids, order, 1)
        return np.where(out == n, -1, out)


def _valid(embeddings: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    v = embeddings.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).cast("array<double>").alias("v"))
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    return v.where(F.col("vec_id").isNotNull() & F.coalesce(fine, F.lit(False))).dropDuplicates(["vec_id", "v"])


#: What names a shard: the length of its vectors, its cell, and its part of the cell.
_SHARD = ["dim", "cell", "part"]


def _build(table: pa.Table) -> pa.Table:
    ids = table.column("ids").to_pylist()
    v = table.column("v").combine_chunks().flatten().to_numpy().reshape(len(ids), -1)  # one length in a shard
    order = sorted(range(len(ids)), key=lambda k: ids[k][0])
    v = v[order]
    g = Graph.build(_unit(v))
    parts = [(x.astype("<i4").tobytes(), y.astype("<i4").tobytes(), y.shape[1]) for x, y in g.levels]
    flat = [x for k in order for x in ids[k]]
    counts = [len(ids[k]) for k in order]
    return pa.table({**{c: table.column(c).slice(0, 1) for c in _SHARD}, "vectors": pa.array([v.astype("<f8").tobytes()]), "ids": pa.array([flat], pa.list_(pa.int64())), "counts": pa.array([counts], pa.list_(pa.int32())), "nodes": pa.array([[p[0] for p in parts]], pa.list_(pa.binary())), "links": pa.array([[p[1] for p in parts]], pa.list_(pa.binary())), "degrees": pa.array([[p[2] for p in parts]], pa.list_(pa.int32()))})


_INDEX = "dim int, cell int, part int, vectors binary, ids array<bigint>, counts array<int>, nodes array<binary>, links array<binary>, degrees array<int>"




class Cells:
    """Centres for each length of vectors; lengths without any have one cell, number 0."""

    def __init__(self, centres: dict[int, np.ndarray]):
        self.centres = centres

    @staticmethod
    def centres_of(unit: np.ndarray, k: int, rounds: int = 6, seed: int = 2) -> np.ndarray:
        c = unit[np.random.default_rng(seed).permutation(len(unit))[:k]]
        for _ in range(rounds):
            own = np.concatenate([(unit[a : a + 4096] @ c.T).argmax(1) for a in range(0, len(unit), 4096)])
            sums = np.zeros_like(c)
            np.add.at(sums, own, unit)
            norm = np.linalg.norm(sums, axis=1, keepdims=True)
            c = np.where(norm > 0, sums / np.maximum(norm, 1e-12), c).astype(np.float32)
        return c

    def ranked(self, v: np.ndarray, most: int) -> np.ndarray:
        """The nearest cells of each vector, best first."""
        c = self.centres.get(v.shape[1])
        if c is None:
            return np.zeros((len(v), 1), np.int32)
        return np.argsort(-(_unit(v) @ c.T), axis=1, kind="stable")[:, :most].astype(np.int32)


def _by_length(vectors: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Places and matrix of the vectors of each length, in runs of a bounded size."""
    lens = np.asarray(vectors.value_lengths())
    for dim in np.unique(lens):
        at = np.flatnonzero(lens == dim)
        for a in range(0, len(at), 4096):
            some = at[a : a + 4096]
            yield some, vectors.take(pa.array(some)).flatten().to_numpy(zero_copy_only=False).reshape(len(some), -1)


def _celled(vectors: DataFrame, cells: Cells, most: int = 1) -> DataFrame:
    """``vectors`` (with a column v) with ``cells``, the numbers of the nearest cells."""
    sent = vectors.sparkSession.sparkContext.broadcast(cells)

    def near(it: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for v in it:
            out: list[list[int]] = [[]] * len(v)
            for at, x in _by_length(v):
                for i, row in zip(at.tolist(), sent.value.ranked(x, most).tolist(), strict=True):
                    out[i] = row
            yield pa.array(out, pa.list_(pa.int32()))

    return vectors.withColumn("cells", F.arrow_udf(near, "array<int>", F.ArrowUDFType.SCALAR_ITER)("v"))


@dataclass(frozen=True)
class Index:
    """The graphs, one row for each shard, the centres, and how many parts each (dim, cell) has."""

    graphs: DataFrame
    vectors: DataFrame
    cells: Cells
    parts: DataFrame


def index(vectors: DataFrame, k: int, shard: int | None = None) -> Index:
    """Shards with their vectors, ids and flat neighbour arrays.  ``shard``: vectors in each, if given.

    ``vectors`` holds a row of id and vector once.  Centres are fitted on a sample of about ``CELL_SAMPLE``
    vectors; every vector is indexed.
    """
    spark = vectors.sparkSession
    w = Window.partitionBy("v").orderBy("vec_id")
    distinct = vectors.withColumn("rn", F.row_number().over(w)).where(F.col("rn") <= k + 1).groupBy("v").agg(F.sort_array(F.collect_list("vec_id")).alias("ids"))
    distinct = shared_table(distinct.withColumn("dim", F.size("v")), "vectors")
    sizes = {r["dim"]: r["count"] for r in distinct.groupBy("dim").count().collect()}
    n = sum(sizes.values())
    each = shard or min(MOST_SHARD, max(SHARD, math.isqrt(40 * n)))
    wanted = {d: min(CELLS, round(m / each)) for d, m in sizes.items() if round(m / each) > 1}
    centres = {}
    if wanted:
        toss = F.shiftrightunsigned(F.xxhash64(F.get("ids", 0), F.lit("cell")), 11) / float(1 << 53)
        chance = F.coalesce(*[F.when(F.col("dim") == d, F.lit(CELL_SAMPLE / len(wanted) / sizes[d])) for d in wanted])
        some = distinct.where(F.col("dim").isin(list(wanted)) & (toss < chance)).orderBy(F.get("ids", 0)).select("v").toArrow().column("v").combine_chunks()
        rows: dict[int, list] = {}
        for _, x in _by_length(some):
            rows.setdefault(x.shape[1], []).append(_unit(x))
        centres = {d: Cells.centres_of(np.concatenate(x), wanted[d]) for d, x in rows.items()}
    cells = Cells(centres)
    placed = shared_table(_celled(distinct, cells).select("v", "ids", "dim", F.get("cells", 0).alias("cell")), "placed")
    drop_table(distinct)
    parts = shared_table(placed.groupBy("dim", "cell").agg(F.ceil(F.count("*") / (2 * each)).cast("int").alias("parts")), "parts")
    dealt = placed.join(F.broadcast(parts), ["dim", "cell"]).withColumn("part", F.pmod(F.xxhash64(F.get("ids", 0)), F.col("parts")).cast("int")).drop("parts")
    graphs = shared_table(dealt.groupBy(*_SHARD).applyInArrow(_build, _INDEX), "graphs")
    return Index(graphs, placed, cells, parts)


def probes(queries: DataFrame, ix: Index, k: int, sample: int = PROBED, reach: float = REACH) -> int:
    """How many of its nearest cells a query asks, so that a share ``reach`` of the sample's exact neighbours is in them."""
    if not ix.cells.centres:
        return 1
    asked = queries.where(F.size("v").isin(list(ix.cells.centres))).orderBy(F.xxhash64("vec_id", "v"), "vec_id").limit(sample).collect()
    by: dict[int, list] = {}
    for r in asked:
        by.setdefault(len(r["v"]), []).append(r["v"])
    sent = queries.sparkSession.sparkContext.broadcast({d: _unit(np.array(x)) for d, x in by.items()})

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for at, x in _by_length(batch.column(0)):
                q = sent.value.get(x.shape[1])
                if q is None:
                    continue
                s = q @ _unit(x).T
                s[s > 1 - 1e-6] = -9  # the query itself
                top = np.argpartition(-s, min(k, s.shape[1]) - 1, axis=1)[:, :k]
                cell = np.asarray(batch.column(1))[at]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(top.size, x.shape[1]), pa.int32()), pa.array(np.repeat(np.arange(len(q)), top.shape[1])), pa.array(cell[top].ravel(), pa.int32()), pa.array(np.take_along_axis(s, top, 1).ravel().astype(np.float64))], names=["dim", "q", "cell", "s"])

    best = ix.vectors.select("v", "cell").mapInArrow(run, "dim int, q bigint, cell int, s double").where("s > -2")
    w = Window.partitionBy("dim", "q").orderBy(F.desc("s"), "cell")
    rows = best.withColumn("rn", F.row_number().over(w)).where(F.col("rn") <= k).collect()  # k rows for each sample query
    order = {d: np.argsort(ix.cells.ranked(np.array(x), CELLS), axis=1) for d, x in by.items()}
    depth = sorted(int(order[r["dim"]][r["q"], r["cell"]]) + 1 for r in rows)
    return depth[min(len(depth) - 1, math.ceil(reach * len(depth)))] if depth else 1


def search(queries: DataFrame, ix: Index, k: int = 5, beam: int = BEAM, block: int = QUERY_BLOCK) -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest of each query (vec_id, v), itself left out.

    An id with several vectors, asked or found, counts once, by its best pair.
    """
    spark = queries.sparkSession
    queries = shared_table(queries, "queries")
    routed = _celled(queries, ix.cells, probes(queries, ix, k)).withColumn("dim", F.size("v")).withColumn("cell", F.explode("cells")).drop("cells")
    routed = routed.join(F.broadcast(ix.parts), ["dim", "cell"]).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).drop("parts")
    routed = shared_table(routed, "routed")
    loads = routed.groupBy(*_SHARD).agg(F.ceil(F.count("*") / block).alias("blocks"))
    asked = routed.join(loads, _SHARD).withColumn("qblock", F.pmod(F.xxhash64("vec_id", "v"), "blocks"))
    asked = asked.groupBy(*_SHARD, "qblock").agg(F.sort_array(F.collect_list(F.struct("vec_id", "v"))).alias("qs"))
    work = asked.join(ix.graphs, _SHARD).repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), *_SHARD, "qblock")

    def run(it):
        for batch in it:
            for r in range(batch.num_rows):
                one = {f.name: batch.column(i)[r] for i, f in enumerate(batch.schema)}
                yield from _answers(one, k, beam)

    def _answers(one, k, beam):
        dim = one["dim"].as_py()
        v = np.frombuffer(one["vectors"].as_py(), "<f8").reshape(-1, dim)
        counts = np.array(one["counts"].as_py())
        ids, first = np.array(one["ids"].as_py()), np.cumsum(counts) - counts
        levels = [(np.frombuffer(a, "<i4").astype(np.int64), np.frombuffer(b, "<i4").reshape(-1, d)) for a, b, d in zip(one["nodes"].as_py(), one["links"].as_py(), one["degrees"].as_py(), strict=True)]
        qs = one["qs"].as_py()
        q = np.array([x["v"] for x in qs], np.float64)
        g, unit = Graph(_unit(v), levels), _unit(q)
        wide = int(beam * max(1.0, len(v) / SHARD) ** 0.5)  # a larger graph takes a wider beam for the same recall
        most = 4 * (k + 1) * int(np.unique(ids, return_counts=True)[1].max())  # room for ids with several vectors
        wide = max(wide, min(most, len(v)))
        parts = [g.search(unit[a : a + ASKED], wide)[:, :most] for a in range(0, len(q), ASKED)]
        width = max(x.shape[1] for x in parts)
        got = np.concatenate([np.pad(x, ((0, 0), (0, width - x.shape[1])), constant_values=-1) for x in parts])
        scale = np.abs(v).max(1)
        norm = np.linalg.norm(v / scale[:, None], axis=1)
        out = []
        for x, vec, near in zip(qs, q, got, strict=True):
            near = near[near >= 0]
            m = np.abs(vec).max()
            score = ((v[near] / scale[near, None]) @ (vec / m)) / (norm[near] * np.linalg.norm(vec / m))
            best: dict[int, float] = {}
            for s, nn in zip(score, near, strict=True):
                for c in ids[first[nn] : first[nn] + counts[nn]].tolist():
                    if c != x["vec_id"] and s > best.get(c, -np.inf):
                        best[c] = s
            out += [(x["vec_id"], c, s) for c, s in sorted(best.items(), key=lambda e: (-e[1], e[0]))[:k]]
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*out, strict=True)], schema=pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())]))

    found = work.mapInArrow(run, "query_id bigint, vec_id bigint, score double").groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    w = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def nearest(embeddings: DataFrame, k: int = 5, every: int = 50, id_col: str = "vec_id", vec_col: str = "embedding", shard: int | None = None) -> DataFrame:
    """The k nearest of every vector whose id is divisible by ``every``, among all others."""
    vectors = shared_table(_valid(embeddings, id_col, vec_col), "valid")
    return search(vectors.where(F.pmod("vec_id", F.lit(every)) == 0), index(vectors, k, shard), k)


def as_query(embeddings: DataFrame) -> DataFrame:
    return nearest(embeddings)
