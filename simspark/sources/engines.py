"""Similarity engines over given tables: scoring is a projection, so Catalyst prunes and pushes below it.

An engine scores every object of its database against one query on 0 to 100, the more the nearer, rounded
before any ordering so that ties are the same everywhere and go to the smaller object id.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field, replace
from functools import reduce
from operator import add
from typing import TYPE_CHECKING

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from simspark.functions.bags import PERCENT, ScoreMap
from simspark.model import Measure, Tau

if TYPE_CHECKING:
    from simspark.operators.filters import RankedSource

TERMS = ("thble", "thing", "thtion", "attion", "erble")
DIGITS = 6


@dataclass(frozen=True)
class Capabilities:
    sorted: bool = True
    random: bool = True
    scores_visible: bool = True
    accepts_predicate: bool = True
    page_size: int = 100
    prefix_consistent: bool = True


@dataclass(frozen=True)
class Engine:
    """A named scoring projection over a database: ``score`` makes a column, ``key`` is the object id."""

    name: str
    db: DataFrame
    key: str
    score: Callable[[DataFrame], Column]
    query: str = "q"
    kinds: frozenset[str] = frozenset({"text"})
    capabilities: Capabilities = field(default_factory=Capabilities)
    index: RankedSource | None = None  # the ranking as stored pages, which are read on request

    def can_rank(self, kind: str) -> bool:
        """Whether the engine can be asked about a database of this kind."""
        return kind in self.kinds

    def over(self, where: Column | str | None) -> Engine:
        """The same engine over a part of its database; the predicate reaches the scan."""
        if where is None:
            return self
        if not self.capabilities.accepts_predicate:
            raise ValueError(f"{self.name} takes no predicate")
        return replace(self, db=self.db.where(where), index=None)

    def of_objects(self, ids: DataFrame) -> Engine:
        """The same engine over the objects of a small table (o_id): they are picked before any is scored."""
        if not self.capabilities.random:
            raise ValueError(f"{self.name} cannot be asked for given objects")
        few = F.broadcast(ids.select(F.col("o_id").alias("_asked")))
        return replace(self, db=self.db.join(few, F.col(self.key).cast("long") == F.col("_asked"), "left_semi"), index=None)

    def scores(self, extra: list[str] | None = None) -> DataFrame:
        """(q_id, o_id, score) of all objects, unsorted; further columns of the database on request."""
        keep = [F.lit(self.query).alias("q_id"), F.col(self.key).cast("long").alias("o_id")]
        return once(self.db, keep, {"score": F.round(self.score(self.db), DIGITS)}, extra)

    def rank(self, n: int | None = None, ranks: bool = False) -> DataFrame:
        """The first n objects (None: all, without a sort unless ranks are asked for)."""
        rows = self.scores()
        if n is not None:
            if not self.capabilities.sorted:
                raise ValueError(f"{self.name} does not sort: ask for all and take the best")
            rows = rows.orderBy(F.desc("score"), "o_id").limit(n)
        if ranks:
            from pyspark.sql import Window

            rows = rows.withColumn("rank", F.row_number().over(Window.partitionBy("q_id").orderBy(F.desc("score"), "o_id")).cast("long"))
        return rows

    def pair_scores(self, pairs: DataFrame) -> DataFrame:
        """Scores of given (q_id, o_id) pairs; objects that no pair names are left out before the scoring."""
        named = pairs.select(F.col("o_id").alias("_asked")).distinct()
        own = replace(self, db=self.db.join(named, F.col(self.key).cast("long") == F.col("_asked"), "left_semi"))
        return pairs.select("q_id", "o_id").join(own.scores().drop("q_id"), "o_id").select("q_id", "o_id", "score")


def once(db: DataFrame, keep: list[Column], scores: dict[str, Column], extra: list[str] | None = None) -> DataFrame:
    """A projection whose scores are computed once for a row: as they look non-deterministic, filters that use them stay above."""
    still = F.monotonically_increasing_id() * F.lit(0.0)
    return db.select(*keep, *[(v + still).alias(k) for k, v in scores.items()], *(extra or []))


def rank_measure(e: Engine, n: int | None, t: Tau, f: ScoreMap = PERCENT) -> Measure:
    """Singleton bags of the mapped scores of an engine's first n objects; of their ranks, where scores are not shown."""
    if not e.capabilities.scores_visible:
        return Measure.scored(e.rank(n, ranks=True).withColumn("score", f.column(F.array(F.col("rank").cast("double")))), t)
    return Measure.scored(e.rank(n).withColumn("score", f.column(F.array("score"))), t)


def score_measure(e: Engine, pairs: DataFrame, t: Tau, f: ScoreMap = PERCENT) -> Measure:
    return Measure.scored(e.pair_scores(pairs).withColumn("score", f.column(F.array("score"))), t)


def relax(engine: Engine, request: Sequence) -> tuple[list, list]:
    """Split the conditions of a call into what the engine understands and the rest, which the algebra must check."""
    takes = engine.capabilities.accepts_predicate
    known = {engine.key, "o_id", *engine.db.columns}
    understood = [p for p in request if takes and p.side == "o" and p.column in known]
    return understood, [p for p in request if p not in understood]


# Text.

def tokens(text: str | Column = "text") -> Column:
    return F.regexp_extract_all(F.lower(F.col(text) if isinstance(text, str) else text), F.lit(r"[\p{L}]+"), F.lit(0))


def _whole(term: str) -> str:
    return rf"(?<!\p{{L}}){term}(?!\p{{L}})"


def _holds(low: Column, term: str) -> Column:
    """Whether a lower-cased text has a term among its tokens; only texts with its letters in a row are matched."""
    return F.when(low.contains(term), low.rlike(_whole(term))).otherwise(F.lit(False)) if term.isalpha() else F.lit(False)


_STATS: dict[tuple, tuple[int, dict[str, int]]] = {}


def term_stats(db: DataFrame, terms: tuple[str, ...] = TERMS, text: str = "text") -> tuple[int, dict[str, int]]:
    """Objects, and objects that hold each term: one aggregate, taken once for a database in a session."""
    known = (db.sparkSession.sparkContext.applicationId, db.semanticHash(), tuple(sorted(db.inputFiles())), terms, text)
    if known not in _STATS:
        _STATS[known] = _count_terms(db, terms, text)
    return _STATS[known]


def _count_terms(db: DataFrame, terms: tuple[str, ...], text: str) -> tuple[int, dict[str, int]]:
    row = db.select(F.lower(F.col(text)).alias("t")).agg(F.count("*").alias("n"), *[F.coalesce(F.sum(_holds(F.col("t"), x).cast("long")), F.lit(0)).alias(f"d{i}") for i, x in enumerate(terms)]).first()
    return row["n"], {x: row[f"d{i}"] for i, x in enumerate(terms)}


def _tokenised(db: DataFrame, text: str = "text") -> DataFrame:
    return db.withColumn("_tokens", tokens(text))


def weighted_text(db: DataFrame, key: str = "doc_id", terms: tuple[str, ...] = TERMS, name: str = "E") -> Engine:
    """Share of the terms' inverse document frequencies that a text holds."""
    import math

    n, df = term_stats(db, terms)
    idf = {x: math.log(1 + n / d) if d else 0.0 for x, d in df.items()}
    total = sum(idf.values()) or 1.0

    def score(_: DataFrame) -> Column:
        out = F.lit(0.0)
        for x in terms:
            out = out + F.when(_holds(F.lower("text"), x), F.lit(idf[x])).otherwise(F.lit(0.0))
        return F.lit(100.0) * out / F.lit(total)

    return Engine(name, db, key, score, " ".join(terms))


def coverage(db: DataFrame, key: str = "doc_id", terms: tuple[str, ...] = TERMS, name: str = "H", text: str = "text") -> Engine:
    """Share of the terms that a text holds."""

    def score(_: DataFrame) -> Column:
        held = reduce(add, [_holds(F.lower(text), x).cast("int") for x in dict.fromkeys(terms)])
        return F.lit(100.0) * held / len(terms)

    return Engine(name, db, key, score, " ".join(terms))


def _occurrences(low: Column, term: str) -> Column:
    """How often a lower-cased text has a term among its tokens."""
    return F.when(low.contains(term), F.regexp_count(low, F.lit(_whole(term)))).otherwise(F.lit(0)) if term.isalpha() else F.lit(0)


def hits_text(db: DataFrame, key: str = "doc_id", terms: tuple[str, ...] = TERMS, name: str = "I", half: int = 8) -> Engine:
    """Occurrences of the terms in the whole text, saturated: ``half`` of them give 50."""

    def score(_: DataFrame) -> Column:
        n = reduce(add, [_occurrences(F.lower("text"), x) for x in dict.fromkeys(terms)])
        return F.lit(100.0) * n / (n + half)

    return Engine(name, db, key, score, " ".join(terms))


def frequency_text(db: DataFrame, key: str = "doc_id", terms: tuple[str, ...] = TERMS, name: str = "A") -> Engine:
    """Saturated term frequencies, weighted; 100 for all terms held very often."""
    import math

    n, df = term_stats(db, terms)
    idf = {x: math.log(1 + n / d) if d else 0.0 for x, d in df.items()}
    total = sum(idf.values()) or 1.0

    def score(_: DataFrame) -> Column:
        out = F.lit(0.0)
        for x in terms:
            tf = _occurrences(F.lower("text"), x)
            out = out + F.lit(idf[x]) * tf / (tf + 1.2)
        return F.lit(100.0) * out / F.lit(total)

    return Engine(name, db, key, score, " ".join(terms))


# Vectors.

def _dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def vector(db: DataFrame, q: list[float], q_id: str, name: str = "V", part: tuple[int, int] | None = None, key: str = "vec_id", vec: str = "embedding") -> Engine:
    """50 (1 + cosine) on all components, or on a run of them (first from 1, length)."""
    target = q[part[0] - 1 : part[0] - 1 + part[1]] if part else q

    def score(_: DataFrame) -> Column:
        v = F.col(vec).cast("array<double>")
        v = F.slice(v, *part) if part else v
        t = F.array(*[F.lit(float(x)) for x in target])
        return 50.0 * (1.0 + _dot(v, t) / (F.sqrt(_dot(v, v)) * F.sqrt(_dot(t, t))))

    return Engine(name, db, key, score, q_id, frozenset({"vector"}))


def vector_of(db: DataFrame, vec_id: int) -> list[float]:
    return [float(x) for x in db.where(F.col("vec_id") == vec_id).select("embedding").first()[0]]


# Attributes, strings and sets.

def numeric(db: DataFrame, key: str, col: str, at: float, span: float, name: str) -> Engine:
    return Engine(name, db, key, lambda _: F.greatest(F.lit(0.0), 100.0 * (1.0 - F.abs(F.col(col) - at) / span)), "q", frozenset({"attribute"}))


def date(db: DataFrame, key: str, col: str, day: str, span: float, name: str) -> Engine:
    return Engine(name, db, key, lambda _: F.greatest(F.lit(0.0), 100.0 * (1.0 - F.abs(F.datediff(F.col(col), F.lit(day).cast("date"))) / span)), "q", frozenset({"attribute"}))


def interval(db: DataFrame, key: str, lo: Column, hi: Column, at: tuple[float, float], span: float, name: str) -> Engine:
    """Nearness of intervals: their gap against a span."""
    gap = F.greatest(F.lit(0.0), lo - at[1], F.lit(at[0]) - hi)
    return Engine(name, db, key, lambda _: F.greatest(F.lit(0.0), 100.0 * (1.0 - gap / span)), "q", frozenset({"attribute"}))


def category(db: DataFrame, key: str, col: str, value: str, name: str) -> Engine:
    return Engine(name, db, key, lambda _: F.when(F.col(col) == value, 100.0).otherwise(0.0), "q", frozenset({"attribute"}))


def string(db: DataFrame, key: str, col: str, value: str, name: str = "S") -> Engine:
    """Edit distance against the longer length."""
    return Engine(name, db, key, lambda _: 100.0 * (1.0 - F.levenshtein(F.col(col), F.lit(value)) / F.greatest(F.length(col), F.lit(len(value)))), value, frozenset({"string"}))


def set_overlap(db: DataFrame, words: list[str], key: str = "doc_id", name: str = "J") -> Engine:
    """Overlap of a text's distinct words with the given ones, over their union."""
    given = F.array(*map(F.lit, sorted(set(words))))
    return Engine(name, _tokenised(db), key, lambda _: 100.0 * F.size(F.array_intersect("_tokens", given)) / F.size(F.array_union("_tokens", given)), "set")


def udf_engine(db: DataFrame, key: str, col: str, fn: Callable, name: str = "F") -> Engine:
    """A foreign function, called on Arrow batches of one column."""
    from pyspark.sql.functions import pandas_udf

    return Engine(name, db, key, lambda _: pandas_udf(fn, "double")(F.col(col)), name, capabilities=Capabilities(accepts_predicate=False))
