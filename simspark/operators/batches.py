"""The best objects of vector engines for many query objects at once: products of blocks in tasks, then exact scores.

A task gets a part of the database and all queries of a block.  Matrix products give the cosines of all its pairs
to some 1e-14; pairs that may be among the best of their query, allowing for the digits that scores are rounded
to, are scored again, summed in the order that the engines' own expression sums.  No pair leaves a task but these.

Edge cases: a vector that is null, holds a null or differs in length from the query has a null score and comes
last; a score without a value (a zero vector, infinite components) is NaN and comes first, as Spark sorts it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from simspark.operators.relational import in_blocks

#: Part of a vector (first component from 1, length), or None for the whole.
Part = tuple[int, int] | None
#: Mean cosines that differ by more than this differ in the same direction after rounding (to 1e-6 of 100, then 1e-9 of 1).
MARGIN = 5e-8
QUERIES_AT_ONCE, PAIRS_AT_ONCE, PROBE = 512, 100_000, 20


def _vectors(column: pa.ChunkedArray | pa.Array, width: int | None) -> tuple[np.ndarray, dict[int, tuple[np.ndarray, np.ndarray]]]:
    """Rows without a usable vector, and for each length (cut at ``width``) its rows and their matrix."""
    col = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    n, starts = len(col), col.offsets.to_numpy()
    lengths = np.where(col.is_valid().to_numpy(zero_copy_only=False), np.diff(starts), -1)
    flat = col.values.cast(pa.float64())
    lost, flat = flat.is_null().to_numpy(zero_copy_only=False), flat.fill_null(0.0).to_numpy(zero_copy_only=False)
    lengths = np.minimum(lengths, width) if width else lengths
    out, usable = {}, np.zeros(n, bool)
    for length in np.unique(lengths[lengths >= 0]).tolist():
        rows = np.flatnonzero(lengths == length)
        at = starts[rows][:, None] + np.arange(length)
        rows, at = (x[~lost[at].any(axis=1)] for x in (rows, at))
        usable[rows] = True
        if len(rows):
            out[length] = rows, flat[at]
    return np.flatnonzero(~usable), out


def _in_order(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Products summed from the first component to the last, as the engines' expression sums them."""
    return np.add.accumulate(x * y, axis=1)[:, -1] if x.shape[1] else np.zeros(len(x))


def _slices(m: np.ndarray, parts: tuple[Part, ...]) -> list[np.ndarray]:
    return [m if p is None else m[:, p[0] - 1 : p[0] - 1 + p[1]] for p in parts]


def _first_copies(ids: np.ndarray, m: np.ndarray, n: int) -> np.ndarray:
    """The n least ids of each vector: copies have one score, so no other can be among the n best."""
    if not m.shape[1]:
        return np.argsort(ids, kind="stable")[:n]
    _, which = np.unique(np.ascontiguousarray(m).view(np.dtype((np.void, 8 * m.shape[1])))[:, 0], return_inverse=True)
    order = np.lexsort((ids, which))
    which = which[order]
    first = np.flatnonzero(np.r_[True, which[1:] != which[:-1]])
    place = np.arange(len(order)) - np.repeat(first, np.diff(np.r_[first, len(order)]))
    return np.sort(order[place < n])


def _unit(m: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    norm = np.sqrt(_in_order(m, m))
    return m / norm[:, None], norm


def _mean_of_all(q: list[np.ndarray], v: list[np.ndarray], n: int, floor: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pairs whose mean may be among the n best of their query; ``floor`` is raised to the n-th best met so far."""
    mean = (_cosines(np.hstack(q), np.hstack(v)) if all(x.shape[1] for x in q) else sum(map(_cosines, q, v))) / len(q)
    if mean.shape[1] >= n:
        np.maximum(floor, np.partition(mean, mean.shape[1] - n, axis=1)[:, -n], out=floor)
    return np.nonzero(mean >= floor[:, None] - MARGIN)


def _mean_over_floors(q: list[np.ndarray], v: list[np.ndarray], n: int, floor: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The same for two engines, with the bound of each query from a probe of the first engine's best and a floor for each side."""
    a, b = (_cosines(x, y) for x, y in zip(q, v, strict=True))
    rows, k = a.shape[1], min(a.shape[1], PROBE * n)
    if rows >= n:
        probe = np.argpartition(a, rows - k, axis=1)[:, -k:]
        means = (np.take_along_axis(a, probe, 1) + np.take_along_axis(b, probe, 1)) / 2
        np.maximum(floor, np.partition(means, k - n, axis=1)[:, -n], out=floor)
    bound = 2 * (floor - MARGIN)
    with np.errstate(invalid="ignore"):  # without a bound, or with an unbounded side, a side has no floor
        f1, f2 = (np.nan_to_num(bound - x.max(axis=1, initial=-np.inf), nan=-np.inf) for x in (b, a))
    at = np.nonzero((a >= f1[:, None]) & (b >= f2[:, None]))
    keep = a[at] + b[at] >= bound[at[0]]
    return at[0][keep], at[1][keep]


def _cosines(q: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Where there is no value the pair comes before all others."""
    c = q @ v.T
    c[np.isnan(c) if q.shape[1] else ...] = np.inf
    return c


def best_pairs(d: DataFrame, queries: DataFrame, n: int, parts: tuple[Part, ...] = (None,), bounded: bool = False, most: int = 8192) -> DataFrame:
    """(q_id, o_id, s1, ...) that hold the n best of every query by the mean of the engines, with unrounded scores of 0 to 100.

    ``d`` is (id, vector), ``queries`` (q_id, vector); the engines look at ``parts`` of the vectors, one after
    another from the first component on.  Some ``most`` queries are sent to the tasks at a time.
    """
    sc = d.sparkSession.sparkContext
    pieces = min(2 * sc.defaultParallelism, max(1, d.count() // 1000))  # work grows with the square of the table, what is dealt does not
    width = None if parts == (None,) else max(a + k - 1 for a, k in parts)
    names = ["q_id", "o_id", *(f"s{k + 1}" for k in range(len(parts)))]
    choose = _mean_over_floors if bounded else _mean_of_all

    def answer(block: DataFrame) -> DataFrame:
        asked = block.toArrow()
        q_ids = asked.column(0).combine_chunks()
        sent = sc.broadcast((q_ids, *_vectors(asked.column(1), width)))

        def rows(qi: np.ndarray, ids: np.ndarray, scores: list[np.ndarray | None]) -> pa.RecordBatch:
            null = pa.nulls(len(qi), pa.float64())
            return pa.RecordBatch.from_arrays([sent.value[0].take(pa.array(qi)), pa.array(ids, pa.int64()), *(null if s is None else pa.array(s) for s in scores)], names=names)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            q_ids, _, asked = sent.value
            floors = {length: np.full(len(at), -np.inf) for length, (at, _) in asked.items()}
            with np.errstate(all="ignore"):
                sides = {length: [(x, *_unit(x)) for x in _slices(m, parts)] for length, (_, m) in asked.items()}
                for batch in batches:
                    ids = batch.column(0).to_numpy(zero_copy_only=False)
                    unusable, found = _vectors(batch.column(1), width)
                    for length, (at, m) in found.items():
                        if length in asked:
                            kept = _first_copies(ids[at], m, n)
                            yield from scored(asked[length][0], sides[length], floors[length], ids[at][kept], _slices(m[kept], parts))
                    # pairs without a score fill up queries that have fewer than n others
                    for length in (None, *asked):
                        qi = asked[length][0] if length is not None else sent.value[1]
                        others = [unusable if length is not None else np.arange(len(ids)), *(at for k, (at, _) in found.items() if length is not None and k != length)]
                        few = np.sort(ids[np.concatenate(others)])[:n]
                        if len(few) and len(qi):
                            yield rows(np.repeat(qi, len(few)), np.tile(few, len(qi)), [None] * len(parts))

        def scored(qi, sides, floor, ids, vectors) -> Iterator[pa.RecordBatch]:
            units = [_unit(x) for x in vectors]
            for i in range(0, len(qi), QUERIES_AT_ONCE):
                some = slice(i, i + QUERIES_AT_ONCE)
                a, b = choose([u[some] for _, u, _ in sides], [u for u, _ in units], n, floor[some])
                for j in range(0, len(a), PAIRS_AT_ONCE):
                    x, y = a[j : j + PAIRS_AT_ONCE] + i, b[j : j + PAIRS_AT_ONCE]
                    exact = [50.0 * (1.0 + _in_order(q[x], v[y]) / (nq[x] * nv[y])) for (q, _, nq), v, (_, nv) in zip(sides, vectors, units, strict=True)]
                    yield rows(qi[x], ids[y], exact)

        return d.repartition(pieces).mapInArrow(run, f"q_id string, o_id bigint, {', '.join(f'{s} double' for s in names[2:])}")

    return in_blocks(queries, answer, most)
