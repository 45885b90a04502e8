"""Quality scores by attention over passages (multiple-instance learning with gated attention).

A text is a bag of passages of ``PASSAGE`` words.  A passage is encoded from hashed words and word
shapes (mean of learned vectors, then tanh).  Gated attention, learned from document labels alone, gives
each passage a weight; the weighted mean of the passages is scored by a logistic unit.  Everything is
trained here, in numpy, on at most ``TRAIN_PER_CLASS`` labelled texts and ``TRAIN_BYTES`` bytes of each
class (both bounds are parameters), weighted to the true class shares; every whole text is scored, every
passage of it.  Only texts are sent to Python and only scores come back.

The model is a fixed 2 MB, whatever the data.  Labels, language, source and id are no inputs of a score.
Edge cases: null or blank text is one passage without words and gets the score of that; a corpus with
no labelled rows or one class gives every text that class's share; repeated rows and null ids are
ordinary, and of several texts of one labelled id the one with the least hash is learned from; an empty
table gives an empty result; clashing column names do not matter, as only doc_id and text are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from simspark.llm import textbytes as T

PASSAGE, TRAIN_PER_CLASS, TRAIN_BYTES = 64, 1500, 32 << 20
FEATURES, WIDTH, ATTENTION = 1 << 14, 32, 16
_CLASS = np.full(256, 4, np.int64)  # 0 lower, 1 upper, 2 digit, 3 not ASCII, 4 other
_CLASS[97:123], _CLASS[65:91], _CLASS[48:58], _CLASS[128:] = 0, 1, 2, 3


def _features(part: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Feature numbers of all words (three columns), each word's passage, each passage's text, its words."""
    buf, offsets = T.flat(part)
    starts, ends = T.word_spans(buf, offsets)
    owner = T.owners(starts, offsets)
    n = len(part)
    words = np.bincount(owner, minlength=n)
    passages = np.maximum(-(-words // PASSAGE), 1)
    first = np.cumsum(passages) - passages
    place = np.arange(len(starts)) - (np.cumsum(words) - words)[owner]
    passage = first[owner] + place // PASSAGE
    text_of = np.repeat(np.arange(n), passages)
    h = T.xxh64(T.lowered(buf), starts, ends)
    size = ends - starts
    kind = _CLASS[buf]
    sums = [np.concatenate([[0], np.cumsum(kind == k)]) for k in (1, 2, 4)]
    upper, digit, other = (np.minimum(s[ends] - s[starts], 3) for s in sums)
    last, head = buf[ends - 1].astype(np.int64), buf[starts].astype(np.int64)
    mark = np.where(kind[ends - 1] == 4, last, 0)
    lead = np.where(kind[starts] == 4, head, kind[starts])
    all_up = (upper > 0) & (sums[0][ends] - sums[0][starts] + sums[2][ends] - sums[2][starts] == size)
    shape = ((((lead * 256 + mark) * 4 + upper) * 4 + digit) * 4 + other) * 16 + np.minimum(size, 7) * 2 + all_up
    again = np.zeros(len(h), np.int64)
    again[1:] = (h[1:] == h[:-1]) & (passage[1:] == passage[:-1])
    half = FEATURES // 2
    columns = [(h % np.uint64(half)).astype(np.int64), half + (T.mixed(shape.astype(np.uint64), 5) % np.uint64(half // 2)).astype(np.int64), half + half // 2 + (again * 8 + np.minimum(size, 7))]
    return np.stack(columns, 1), passage, text_of, np.bincount(passage, minlength=len(text_of))


class Attention:
    """The model: word vectors E, passage layer, gates V and U, attention w, output c."""

    def __init__(self, seed: int = 5):
        r = np.random.default_rng(seed)
        f = lambda *s: (r.standard_normal(s) / np.sqrt(s[0])).astype(np.float32)
        self.p = {"E": (r.standard_normal((FEATURES, WIDTH)) * 0.1).astype(np.float32), "b": np.zeros(WIDTH, np.float32), "V": f(WIDTH, ATTENTION), "U": f(WIDTH, ATTENTION), "w": f(ATTENTION), "c": f(WIDTH), "d": np.zeros(1, np.float32)}

    def passages(self, feats: np.ndarray, passage: np.ndarray, words: np.ndarray) -> np.ndarray:
        x = np.zeros((len(words), WIDTH), np.float32)
        full = np.flatnonzero(words)
        if len(passage):
            heads = np.flatnonzero(np.r_[True, passage[1:] != passage[:-1]])
            got = self.p["E"][feats[:, 0]] + self.p["E"][feats[:, 1]] + self.p["E"][feats[:, 2]]
            x[full] = np.add.reduceat(got, heads, axis=0) / np.sqrt(words[full])[:, None]
        return np.tanh(x + self.p["b"])

    def forward(self, h: np.ndarray, text_of: np.ndarray) -> tuple:
        t, s = np.tanh(h @ self.p["V"]), 1 / (1 + np.exp(-h @ self.p["U"]))
        a = (t * s) @ self.p["w"]
        heads = np.flatnonzero(np.r_[True, text_of[1:] != text_of[:-1]])
        e = np.exp(a - np.maximum.reduceat(a, heads)[text_of])
        weight = e / np.add.reduceat(e, heads)[text_of]
        z = np.add.reduceat(h * weight[:, None], heads, axis=0)
        score = 1 / (1 + np.exp(-(z @ self.p["c"] + self.p["d"])))
        return score, z, weight, t, s, heads

    def score(self, part: pa.Array) -> np.ndarray:
        feats, passage, text_of, words = _features(part)
        return self.forward(self.passages(feats, passage, words), text_of)[0]

    def fit(self, texts: list[str], y: np.ndarray, weight: np.ndarray, rounds: int = 10, batch: int = 32, rate: float = 0.01, seed: int = 3) -> Attention:
        """Adam on the weighted log-loss of documents."""
        rng = np.random.default_rng(seed)
        order = rng.permutation(len(texts))
        groups = [order[i : i + batch] for i in range(0, len(order), batch)]
        made = [_features(pa.array([texts[k] for k in g], pa.string())) for g in groups]
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        v2 = {k: np.zeros_like(v) for k, v in self.p.items()}
        step = 0
        for r in range(rounds):
            for gi in rng.permutation(len(groups)):
                feats, passage, text_of, words = made[gi]
                idx = groups[gi]
                h = self.passages(feats, passage, words)
                score, z, a, t, s, _ = self.forward(h, text_of)
                g = ((score - y[idx]) * weight[idx] / len(idx)).astype(np.float32)
                grad = {"d": np.array([g.sum()], np.float32), "c": z.T @ g}
                dz = g[:, None] * self.p["c"]
                dh = dz[text_of] * a[:, None]
                da_raw = ((h - z[text_of]) * dz[text_of]).sum(1) * a
                dts = da_raw[:, None] * self.p["w"]
                grad["w"] = (t * s).T @ da_raw
                dt, ds = dts * s * (1 - t * t), dts * t * s * (1 - s)
                grad["V"], grad["U"] = h.T @ dt, h.T @ ds
                dh = (dh + dt @ self.p["V"].T + ds @ self.p["U"].T) * (1 - h * h)
                grad["b"] = dh.sum(0)
                scaled = dh / np.sqrt(np.maximum(words, 1))[:, None]
                flat = feats.ravel()
                rows, inv = np.unique(flat, return_inverse=True)
                d_e = np.zeros((len(rows), WIDTH), np.float32)
                mat = np.zeros((len(rows), len(words)), np.float32)
                np.add.at(mat, (inv.ravel(), np.repeat(passage, feats.shape[1])), 1)
                d_e = mat @ scaled + 1e-4 * self.p["E"][rows] / len(groups)
                step += 1
                lr = rate * (1 - 0.9 * r / rounds)
                for k, gr in [*grad.items(), ("E", d_e)]:
                    at = rows if k == "E" else slice(None)
                    m[k][at] = 0.9 * m[k][at] + 0.1 * gr
                    v2[k][at] = 0.99 * v2[k][at] + 0.01 * gr * gr
                    self.p[k][at] -= lr * (m[k][at] / (1 - 0.9**step)) / (np.sqrt(v2[k][at] / (1 - 0.99**step)) + 1e-6)
        return self


def _third(doc_id):
    return F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(3))


def train(docs: DataFrame, labels: DataFrame, per_class: int = TRAIN_PER_CLASS, most_bytes: int = TRAIN_BYTES) -> Attention | float:
    """A model from the labelled rows whose id hash is not held out; a constant where a class is missing."""
    known = labels.where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & (_third(F.col("doc_id")) != 1)).groupBy("doc_id").agg(F.max(F.col("quality").cast("int")).alias("y"))
    share = {r["y"]: r["count"] for r in known.groupBy("y").count().collect()}
    if len(share) < 2:
        return float(next(iter(share), 1))
    # a hash draws about twice what is wanted, so that ranking moves few rows
    chance = F.when(F.col("y") == 1, F.lit((2.0 * per_class + 20) / share[1])).otherwise(F.lit((2.0 * per_class + 20) / share[0]))
    drawn = known.where(F.shiftrightunsigned(F.xxhash64("doc_id"), 11) / float(1 << 53) < chance).select(F.col("doc_id").alias("id"), "y")
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    found = docs.select("doc_id", text.alias("text")).where(F.octet_length("text") <= most_bytes)
    one = found.join(F.broadcast(drawn), F.col("doc_id") == F.col("id")).groupBy("id", "y").agg(F.min(F.struct(F.xxhash64("text").alias("h"), "text")).alias("t"))
    w = Window.partitionBy("y").orderBy(F.xxhash64("id"), "id")
    upto = w.rowsBetween(Window.unboundedPreceding, 0)
    ranked = one.select("id", "y", "t.text").withColumn("rn", F.row_number().over(w)).withColumn("bytes", F.sum(F.octet_length("text")).over(upto))
    rows = ranked.where((F.col("rn") <= per_class) & (F.col("bytes") <= most_bytes)).select("id", "text", "y").collect()
    rows.sort(key=lambda r: r["id"])
    y = np.array([r["y"] for r in rows], np.float32)
    if not len(y) or y.min() == y.max():
        return float(y[0]) if len(y) else max(share, key=share.get)
    total = sum(share.values())
    weight = np.where(y == 1, share[1] / total / y.mean(), share[0] / total / (1 - y.mean())).astype(np.float32)
    return Attention().fit([r["text"] for r in rows], y, weight)


def score_column(docs: DataFrame, labels: DataFrame, per_class: int = TRAIN_PER_CLASS) -> Column:
    """A column of scores (0 to 1) of ``docs``' texts, by a model that is trained now."""
    model = docs.sparkSession.sparkContext.broadcast(train(docs, labels, per_class))

    def scores(it: Iterator[pa.Array]) -> Iterator[pa.Array]:
        m = model.value
        for texts in it:
            parts = [np.full(b - a, m, np.float64) if isinstance(m, float | int) else m.score(part).astype(np.float64) for a, b, part in T.slices(texts)]
            yield pa.array(np.concatenate([np.zeros(0), *parts]))

    return F.arrow_udf(scores, "double", F.ArrowUDFType.SCALAR_ITER)(F.col("text").cast("string"))


def scored(docs: DataFrame, labels: DataFrame, per_class: int = TRAIN_PER_CLASS) -> DataFrame:
    """``docs`` with a column ``quality_score`` (0 to 1)."""
    return docs.withColumn("quality_score", score_column(docs, labels, per_class))


def good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` that the model does not reject."""
    return docs.where(score_column(docs, labels) >= 0.5)


def as_query(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The digest columns of the registered query."""
    s = F.round("quality_score", 9)
    return scored(docs.select("doc_id", "text"), labels).select("doc_id", F.coalesce(_third(F.col("doc_id")) == 1, F.lit(False)).alias("held_out"), s.alias("score"), F.when(s >= 0.5, 1).otherwise(0).alias("predicted"))
