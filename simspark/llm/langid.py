"""Language of a text by a string kernel, Nystroem landmarks and one-versus-rest kernel ridge regression.

The kernel is the blended-spectrum presence kernel: of two texts, the byte n-grams (n = 1 to 3, A-Z
lower-cased) that both hold, over the root of the product of their numbers of n-grams.  A bounded sample
of labelled texts for each language trains the model; some of them are landmarks.  A text is mapped to
its kernels with the landmarks, these to Nystroem features by the inverse root of the landmarks' kernel
matrix, and one ridge regression per language scores the features.  Scoring is a product of a batch's
presence matrix with the landmarks' presence matrix, and of that with one small matrix.  The matrices
have a column for every n-gram of a landmark: no other can count for a kernel with one, and a text's own
number of n-grams is counted over all of them, so the kernel is exact.

The sample is bounded by parameters: ``PER_LANGUAGE`` distinct texts of each language, of the
``LANGUAGES`` languages with most texts, each text of at most ``LONGEST`` bytes, ``SAMPLE_BYTES`` bytes in
all.  So the model does not grow with the data.  Every whole text is read and scored.  Language, source
and id are no inputs of a prediction.

Edge cases: null text and text without a letter give ``und`` with score 0; without any labelled row all
texts are ``und``; with one language all others are that one; rows that repeat an id and a text count as
one in training, and are ordinary rows in scoring; so are null ids; an empty table gives an empty result;
other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from simspark.llm import textbytes as T
from simspark.llm._io import column

PER_LANGUAGE, LANDMARKS, RIDGE, LANGUAGES, LONGEST, SAMPLE_BYTES = 300, 128, 1e-2, 1000, 1 << 17, 64 << 20
_BASE = (0, 1 << 8, (1 << 8) + (1 << 16))
#: Cells of a presence matrix that are held at once.
_CELLS = 4 << 20


def grams(part: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (text, code) pairs, sorted, and the number of distinct n-grams of each text (one at least)."""
    buf, offsets = T.flat(part)
    low = T.lowered(buf).astype(np.int32)
    found, n = [np.zeros(0, np.int32)], np.zeros(len(part), np.int64)
    for k, (a, b) in enumerate(zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)):
        one = low[a:b]
        two = one[:-1] * 256 + one[1:]
        code = np.concatenate([one, two + _BASE[1], two[:-1] * 256 + one[2:] + _BASE[2]])
        code.sort()
        new = np.ones(len(code), bool)
        new[1:] = code[1:] != code[:-1]
        code = code[new]
        found.append(code)
        n[k] = len(code)
    return np.repeat(np.arange(len(part)), n), np.concatenate(found), np.maximum(n, 1)


class KernelModel:
    def __init__(self, texts: list[str], langs: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE, seed: int = 11):
        self.langs = sorted(set(langs))
        rng = np.random.default_rng(seed)
        pick = []
        for lang in self.langs:  # the same number for each language
            own = np.flatnonzero(np.array(langs) == lang)
            pick += rng.permutation(own)[: max(1, landmarks // len(self.langs))].tolist()
        parts = [grams(pa.array([texts[k]], pa.string())) for k in pick]
        self.codes = np.unique(np.concatenate([c for _, c, _ in parts]))
        marks = np.zeros((len(self.codes), len(pick)), np.float32)
        for j, (_, code, n) in enumerate(parts):
            marks[np.searchsorted(self.codes, code), j] = 1 / np.sqrt(n[0])
        self.marks = marks
        values, vectors = np.linalg.eigh((marks.T @ marks).astype(np.float64))
        good = values > 1e-6 * values.max()
        root = vectors[:, good] / np.sqrt(values[good])
        k = np.concatenate([self.kernels(pa.array(texts[i : i + 256], pa.string())) for i in range(0, len(texts), 256)])
        phi = np.c_[k @ root, np.ones(len(k))]
        y = np.where(np.array(langs)[:, None] == np.array(self.langs), 1.0, -1.0)
        count = {a: langs.count(a) for a in self.langs}
        weight = 1 / np.array([count[a] for a in langs])
        gram = (phi * weight[:, None]).T @ phi
        w = np.linalg.solve(gram + ridge * np.eye(len(gram)) * gram.trace() / len(gram), (phi * weight[:, None]).T @ y)
        self.map, self.bias = (root @ w[:-1]).astype(np.float32), w[-1].astype(np.float32)

    def kernels(self, part: pa.Array) -> np.ndarray:
        """Kernels of texts with the landmarks."""
        owner, code, n = grams(part)
        at = np.minimum(np.searchsorted(self.codes, code), len(self.codes) - 1)
        held = self.codes[at] == code if len(self.codes) else np.zeros(len(code), bool)
        owner, at = owner[held], at[held]
        out = np.zeros((len(part), self.marks.shape[1]), np.float32)
        step = max(1, _CELLS // max(len(self.codes), 1))
        for a in range(0, len(part), step):
            lo, hi = np.searchsorted(owner, [a, a + step])
            x = np.zeros((min(step, len(part) - a), len(self.codes)), np.float32)
            x[owner[lo:hi] - a, at[lo:hi]] = 1
            out[a : a + step] = x @ self.marks
        return out / np.sqrt(n)[:, None].astype(np.float32)

    def predict(self, part: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Number of the best language of each text, and its share (0 to 1) after a softmax."""
        f = self.kernels(part) @ self.map + self.bias
        e = np.exp(3 * (f - f.max(1, keepdims=True)))
        p = e / e.sum(1, keepdims=True)
        best = p.argmax(1)
        return best, p[np.arange(len(best)), best].astype(np.float64)


def _fold(doc_id):
    return F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(5))


def sample(docs: DataFrame, per_language: int = PER_LANGUAGE, languages: int = LANGUAGES, most_bytes: int = SAMPLE_BYTES) -> list:
    """(lang, text) rows to learn from, none of them held out; the same for the same rows in any order.

    A hash of id and text draws them: about twice what is wanted goes on to be counted once and ranked.
    """
    lettered = F.col("text").rlike(r"\p{L}") & (F.octet_length("text") <= LONGEST)
    known = docs.where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & (_fold(F.col("doc_id")) != 0) & lettered).select("lang", "text", F.xxhash64("doc_id", "text").alias("h"))
    sizes = known.groupBy("lang").agg(F.approx_count_distinct("h").alias("n"), F.count("*").alias("rows"))
    counts = {r["lang"]: r["n"] for r in sizes.orderBy(F.desc("rows"), "lang").limit(languages).collect()}
    if not counts:
        return []
    wanted = max(1, min(per_language, most_bytes // (4096 * len(counts))))
    chance = F.coalesce(*[F.when(F.col("lang") == k, F.lit((2.0 * wanted + 20) / n)) for k, n in counts.items()], F.lit(0.0))
    drawn = known.where(F.shiftrightunsigned("h", 11) / float(1 << 53) < chance).groupBy("lang", "h").agg(F.min("text").alias("text"))
    w = Window.partitionBy("lang").orderBy("h")
    ranked = drawn.withColumn("rn", F.row_number().over(w)).withColumn("bytes", F.sum(F.octet_length("text")).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    few = (F.col("rn") == 1) | (F.col("bytes") <= most_bytes // len(counts))
    return ranked.where((F.col("rn") <= wanted) & few).select("lang", "text", "h").collect()


def train(docs: DataFrame, per_language: int = PER_LANGUAGE) -> KernelModel | None:
    """A model from labelled rows that are not held out."""
    rows = sorted(sample(docs, per_language), key=lambda r: (r["lang"], r["h"], r["text"]))
    return KernelModel([r["text"] for r in rows], [r["lang"] for r in rows]) if rows else None


def identified(docs: DataFrame, per_language: int = PER_LANGUAGE) -> DataFrame:
    """(doc_id, lang_pred, score) of every text."""
    src = docs.select("doc_id", F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    model = src.sparkSession.sparkContext.broadcast(train(src, per_language))

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for a, b, part in T.slices(column(batch, "text")):
                letters = column(batch, "letters").slice(a, b - a).to_numpy(zero_copy_only=False)
                m = model.value
                best, score = m.predict(part) if m else (np.zeros(b - a, int), np.zeros(b - a))
                names = [m.langs[k] if ok and m else "und" for k, ok in zip(best, letters, strict=True)]
                yield pa.RecordBatch.from_arrays([column(batch, "doc_id").slice(a, b - a), pa.array(names, pa.string()), pa.array(np.where(letters, score, 0.0))], names=["doc_id", "lang_pred", "score"])

    lettered = src.select("doc_id", "text", F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False)).alias("letters"))
    return lettered.mapInArrow(run, f"doc_id {src.schema['doc_id'].dataType.simpleString()}, lang_pred string, score double")


def as_query(docs: DataFrame) -> DataFrame:
    """The digest columns of the registered query."""
    return identified(docs).select("doc_id", F.coalesce(_fold(F.col("doc_id")) == 0, F.lit(False)).alias("held_out"), "lang_pred", F.round("score", 9).alias("score"))
