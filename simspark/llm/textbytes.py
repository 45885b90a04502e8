"""Vectorised work on UTF-8 text held in Arrow string arrays.

All scanning is done on bytes: the white space the operators split at is ASCII, and no ASCII byte
occurs inside a multi-byte UTF-8 character.  A whole text is always processed; ``slices`` bounds the
memory of temporaries by cutting a batch between texts, never inside one.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Bytes of text that one slice of a batch holds, unless a single text is longer.
SLICE_BYTES = 1 << 20

_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32

# The five primes of XXH64, fixed by its specification.
_P1 = np.uint64(11400714785074694791)
_P2 = np.uint64(14029467366897019727)
_P3 = np.uint64(1609587929392839161)
_P4 = np.uint64(9650029242287828579)
_P5 = np.uint64(2870177450012600261)


def flat(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts and the offsets of each (one more than texts); null counts as empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if texts.null_count:
        texts = texts.fill_null("")
    texts = texts.cast(pa.large_string())
    offsets = np.frombuffer(texts.buffers()[1], np.int64, len(texts) + 1, texts.offset * 8) if len(texts) else np.zeros(1, np.int64)
    data = texts.buffers()[2]
    whole = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return whole[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(texts: pa.Array, most: int = SLICE_BYTES) -> Iterator[tuple[int, int, pa.Array]]:
    """Cut an array into runs of whole texts of about ``most`` bytes; yields (from, to, part)."""
    n = len(texts)
    if not n:
        return
    sizes = np.asarray(pc.fill_null(pc.binary_length(texts), 0))
    ends = np.cumsum(sizes.astype(np.int64))
    at = 0
    while at < n:
        base = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, base + most, "right")))
        yield at, to, texts.slice(at, to - at)
        at = to


def is_space(buf: np.ndarray) -> np.ndarray:
    return _SPACE[buf]


def lowered(buf: np.ndarray) -> np.ndarray:
    """A-Z to a-z; every other byte as it is."""
    return _LOWER[buf]


def word_spans(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of runs without ASCII white space, never across two texts."""
    solid = np.zeros(len(buf) + 2, bool)
    solid[1:-1] = ~_SPACE[buf]
    starts = np.flatnonzero(solid[1:-1] & ~solid[:-2])
    ends = np.flatnonzero(solid[1:-1] & ~solid[2:]) + 1
    cuts = offsets[1:-1]
    cuts = np.unique(cuts[(cuts > 0) & (cuts < len(buf))])
    if len(cuts):
        inside = cuts[~_SPACE[buf[cuts]] & ~_SPACE[buf[cuts - 1]]]
        if len(inside):
            starts = np.sort(np.concatenate([starts, inside]))
            ends = np.sort(np.concatenate([ends, inside]))
    return starts, ends


def owners(starts: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Index of the text that each span lies in."""
    return np.searchsorted(offsets, starts, "right") - 1


def spaced(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Lower-cased copy with one space between words: bytes, word starts, word ends, owners.

    A run of neighbouring words of one text is then one slice of the copy.
    """
    starts, ends = word_spans(buf, offsets)
    lens = ends - starts
    new_ends = np.cumsum(lens + 1) - 1
    new_starts = new_ends - lens
    owner = owners(starts, offsets)
    keep = np.zeros(len(buf) + 1, np.int8)
    keep[starts] += 1
    keep[ends] -= 1
    mask = np.cumsum(keep[:-1], dtype=np.int8).astype(bool)
    out = np.full(int(new_ends[-1]) + 1 if len(new_ends) else 0, 32, np.uint8)
    slot = np.zeros(len(out) + 1, np.int8)
    slot[new_starts] += 1
    slot[new_ends] -= 1
    out[np.cumsum(slot[:-1], dtype=np.int8).astype(bool)] = _LOWER[buf[mask]]
    return out, new_starts, new_ends, owner


def _rotl(x: np.ndarray, r: int) -> np.ndarray:
    return (x << np.uint64(r)) | (x >> np.uint64(64 - r))


def _round(acc: np.ndarray, lane: np.ndarray) -> np.ndarray:
    return _rotl(acc + lane * _P2, 31) * _P1


def xxh64(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, seed: int = 42) -> np.ndarray:
    """XXH64 of each slice ``buf[start:end]``, all slices at once."""
    n = len(starts)
    if not n:
        return np.zeros(0, np.uint64)
    padded = np.concatenate([buf, np.zeros(8, np.uint8)])
    wide = np.ndarray((len(buf) + 1,), "<u8", padded, strides=(1,))
    half = np.ndarray((len(buf) + 1,), "<u4", padded, strides=(1,))
    starts = np.asarray(starts, np.int64)
    lens = np.asarray(ends, np.int64) - starts
    s = np.uint64(seed)
    with np.errstate(over="ignore"):
        h = np.full(n, s + _P5, np.uint64)
        at = starts.copy()
        long = np.flatnonzero(lens >= 32)
        if len(long):
            order = long[np.argsort(-lens[long], kind="stable")]
            stripes = lens[order] // 32
            p = starts[order]
            v = [np.full(len(order), x, np.uint64) for x in (s + _P1 + _P2, s + _P2, s, s - _P1)]
            for k in range(int(stripes[0])):
                live = int(np.searchsorted(-stripes, -k, "left"))
                for j in range(4):
                    v[j][:live] = _round(v[j][:live], wide[p[:live] + (32 * k + 8 * j)])
            x = _rotl(v[0], 1) + _rotl(v[1], 7) + _rotl(v[2], 12) + _rotl(v[3], 18)
            for j in range(4):
                x = (x ^ _round(np.zeros_like(x), v[j])) * _P1 + _P4
            h[order] = x
            at[order] += 32 * stripes
        h += lens.astype(np.uint64)
        left = lens & 31
        for k in range(3):
            i = np.flatnonzero(left >= 8 * (k + 1))
            if not len(i):
                break
            lane = _round(np.zeros(len(i), np.uint64), wide[at[i]])
            h[i] = _rotl(h[i] ^ lane, 27) * _P1 + _P4
            at[i] += 8
        i = np.flatnonzero(left & 4)
        if len(i):
            h[i] = _rotl(h[i] ^ (half[at[i]].astype(np.uint64) * _P1), 23) * _P2 + _P3
            at[i] += 4
        for k in range(3):
            i = np.flatnonzero((left & 3) > k)
            if not len(i):
                break
            h[i] = _rotl(h[i] ^ (padded[at[i]].astype(np.uint64) * _P5), 11) * _P1
            at[i] += 1
        h ^= h >> np.uint64(33)
        h *= _P2
        h ^= h >> np.uint64(29)
        h *= _P3
        h ^= h >> np.uint64(32)
    return h


def mixed(h: np.ndarray, salt: int) -> np.ndarray:
    """Another well-mixed 64-bit value of each hash, one for each salt."""
    with np.errstate(over="ignore"):
        x = h ^ (np.uint64(salt) * _P3 + _P5)
        x = (x ^ (x >> np.uint64(32))) * _P2
        x = (x ^ (x >> np.uint64(29))) * _P1
        return x ^ (x >> np.uint64(32))


def line_spans(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and owners of the lines of each text, split at newlines; an empty text has one."""
    breaks = np.flatnonzero(buf == 10)
    n = len(offsets) - 1
    starts = np.concatenate([offsets[:-1], breaks + 1])
    owner = np.concatenate([np.arange(n), np.searchsorted(offsets, breaks, "right") - 1])
    order = np.lexsort((starts, owner))
    starts, owner = starts[order], owner[order]
    ends = np.empty_like(starts)
    ends[:-1] = starts[1:] - 1
    last = np.ones(len(starts), bool)
    last[:-1] = owner[1:] != owner[:-1]
    ends[last] = offsets[owner[last] + 1]
    return starts, ends, owner


def stripped(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Spans without ASCII white space at either end; a blank span becomes empty."""
    solid = np.flatnonzero(~_SPACE[buf])
    if not len(solid):
        return starts, starts.copy()
    first = np.searchsorted(solid, starts, "left")
    last = np.searchsorted(solid, ends, "left") - 1
    some = last >= first
    new_starts = np.where(some, solid[np.minimum(first, len(solid) - 1)], starts)
    new_ends = np.where(some, solid[np.maximum(last, 0)] + 1, starts)
    return new_starts, np.where(some, new_ends, new_starts)
