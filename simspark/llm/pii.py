"""Sanitising of personal data: entities by pattern, and terms that reveal them by co-occurrence.

Protected entities are e-mail and IP addresses, payment cards, telephone numbers and secrets (runs of 16 or
more letters and digits with both among them), found in whole texts.  They are counted in classes: their
kind, and their group inside it (the domain of an address, the network of an IP address, the issuer of a
card, the area of a telephone number, the first letters of a secret).  A term is a run of ASCII letters,
digits, underscores and non-ASCII characters outside entities, A-Z lower-cased.  It occurs with an entity
when it stands in the same line, at most ``NEAR`` terms away.  Over all lines of the corpus, the disclosure
of a class by a term is their pointwise mutual information over the information of the class,
log(p(c|t)/p(c)) / -log p(c): 1 when the term only occurs with the class, 0 when it tells nothing.  Terms
over ``threshold`` that have been seen with at least ``support`` different values of the class are
disclosing, and are taken out of every document: removed when over ``remove``, else generalised to the
name of the kind.  Copies of a document, exact or near, repeat a value and so are no further support.

Counting takes two passes: terms near entities with their support and a lower bound of their corpus count,
then corpus counts of the terms that can still be over the threshold.  Both are aggregated in the tasks
and shuffled as (term, count).  Work is linear in the text: an entity meets a bounded number of terms.
The terms that are left go to the executors as 64-bit hashes when there are at most ``sent``, 17 bytes
each; else the second pass counts all terms by shuffle, and documents get their own disclosing terms by a
join of (row, term) pairs, with the same result.

Edge cases: null text is empty; repeated rows and null ids are ordinary; texts of any length are searched
whole; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simspark.llm import textbytes as T
from simspark.llm._io import column, hot_keys, lookup, shared_table

KINDS = ("email", "ip", "card", "phone")
#: The kinds of the contract and, last, the one that this method adds.
ALL_KINDS = (*KINDS, "secret")
#: Patterns of the entities; fixed values (a possessive run of digits that no digit precedes finds the same matches).
PATTERNS = {
    "email": re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"),
    "ip": re.compile(r"(?<![0-9])[0-9]++(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
    "card": re.compile(r"[0-9]([\x20-]?[0-9])+"),
    "phone": re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"),
}
SECRET = re.compile(r"(?<![A-Za-z0-9])(?=[A-Za-z]*+[0-9])(?=[0-9]*+[A-Za-z])[A-Za-z0-9]{16,}+")
THRESHOLD, REMOVE, SUPPORT, NEAR, SENT_TERMS = 0.9, 0.99, 5, 16, 2_000_000
_DIGIT = re.compile(r"[0-9]")
_TERM_BYTE = np.zeros(256, bool)
_TERM_BYTE[[*range(48, 58), *range(65, 91), *range(97, 123), 95, *range(128, 256)]] = True
_ALNUM_BYTE = np.zeros(256, bool)
_ALNUM_BYTE[[*range(48, 58), *range(65, 91), *range(97, 123)]] = True


def _luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        v = int(c) * (1 + i % 2)
        total += v - 9 * (v > 9)
    return total % 10 == 0


def _valid(kind: str, found: str) -> bool:
    if kind == "ip":
        return all(len(x.lstrip("0")) <= 3 and int(x) <= 255 for x in found.split("."))
    if kind == "email":
        return True
    digits = re.sub(r"[^0-9]", "", found)
    return 16 <= len(digits) <= 19 and _luhn(digits) if kind == "card" else 8 <= len(digits) <= 15


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """Matches of the e-mail pattern; only the run of characters before an @ can begin one."""
    last, at = 0, text.find("@")
    run = re.compile(r"[A-Za-z0-9._%+-]")
    while at >= 0:
        a = at
        while a > last and run.match(text[a - 1]):
            a -= 1
        m = PATTERNS["email"].match(text, a) if a < at else None
        if m:
            yield m.span()
            last = m.end()
        else:
            last = max(last, at + 1)
        at = text.find("@", max(last, at + 1))


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) of valid entities in code points, by kind as listed, then start."""
    out: list[tuple[str, int, int]] = []
    if "@" in text:
        out += [("email", a, b) for a, b in _emails(text)]
    if _DIGIT.search(text):
        for kind in ("ip", "card", "phone"):
            if kind == "card" or ("." if kind == "ip" else "+") in text:
                out += [(kind, *m.span()) for m in PATTERNS[kind].finditer(text) if _valid(kind, m[0])]
    return out


def secret_spans(text: str, base: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    """(secret, start, end) of long runs of letters and digits outside the entities of ``base``."""
    taken = sorted((a, b) for _, a, b in base)
    out = []
    for m in SECRET.finditer(text):
        i = bisect_left(taken, (m.end(), 0))
        if not any(b > m.start() for _, b in taken[max(0, i - len(KINDS)) : i]):  # of each kind at most one reaches in
            out.append(("secret", *m.span()))
    return out


def _hash(text: str) -> int:
    return int.from_bytes(hashlib.blake2b(text.encode(), digest_size=8).digest(), "little", signed=True)


def _class(kind: str, found: str) -> int:
    """The group of an entity inside its kind, as a hash."""
    if kind == "email":
        group = found.rpartition("@")[2].lower()
    elif kind == "ip":
        group = ".".join(found.split(".")[:2])
    elif kind == "secret":
        group = found[:4]
    else:
        group = re.sub(r"[^0-9]", "", found)[: 6 if kind == "card" else 4]
    return _hash(f"{kind}:{group}")


def _terms(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of terms, never across texts."""
    solid = np.zeros(len(buf) + 2, bool)
    solid[1:-1] = _TERM_BYTE[buf]
    starts = np.flatnonzero(solid[1:-1] & ~solid[:-2])
    ends = np.flatnonzero(solid[1:-1] & ~solid[2:]) + 1
    cuts = np.unique(offsets[1:-1])
    cuts = cuts[(cuts > 0) & (cuts < len(buf))]
    inside = cuts[solid[cuts + 1] & solid[cuts]] if len(cuts) else cuts
    if len(inside):
        starts, ends = np.sort(np.concatenate([starts, inside])), np.sort(np.concatenate([ends, inside]))
    return starts, ends


def _long_runs(buf: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Whether each text may hold a secret: 16 letters and digits in a row (a run over two texts does no harm)."""
    bad = np.flatnonzero(~_ALNUM_BYTE[buf])
    gaps = np.diff(np.concatenate([[-1], bad, [len(buf)]]))
    starts = np.concatenate([[-1], bad])[gaps > 16] + 1
    out = np.zeros(len(offsets) - 1, bool)
    for at in (starts, np.concatenate([bad, [len(buf)]])[gaps > 16] - 1):
        out[np.clip(T.owners(at, offsets), 0, len(out) - 1)] = True
    inside = np.searchsorted(starts, offsets[:-1], "left") != np.searchsorted(starts, offsets[1:], "left")
    return out | inside | (np.diff(offsets) == 0)


def entities(part: pa.Array) -> list[list[tuple[str, int, int]]]:
    """Entities of each text in code points: those of the contract by kind and start, then secrets."""
    buf, offsets = T.flat(part)
    mixed = _long_runs(buf, offsets) if len(part) else []
    out = []
    for text, may in zip(part.to_pylist(), mixed, strict=True):
        base = base_spans(text) if text else []
        out.append(base + secret_spans(text, base) if text and may else base)
    return out


def _byte_places(raw: np.ndarray, points: np.ndarray) -> np.ndarray:
    """Byte offsets of code points of a text."""
    heads = np.flatnonzero((raw & 0xC0) != 0x80)
    return points if len(heads) == len(raw) else np.append(heads, len(raw))[points]


def _first(*keys: np.ndarray) -> np.ndarray:
    """Where rows, sorted by the keys, differ from the row before."""
    new = np.ones(len(keys[0]), bool)
    if len(new):
        new[1:] = np.logical_or.reduce([k[1:] != k[:-1] for k in keys])
    return new


def _evidence(part: pa.Array) -> tuple[np.ndarray, ...]:
    """(term, class, kind, value, lines) of a slice of texts; of the values in one line the one with the least hash.

    Term 0 stands for the line itself.  A row of kind -1 counts all lines.  One of kind -2 counts the lines that
    hold a term in the texts with entities: no more than the corpus has, so enough to rule terms out early.
    """
    whole, _ = T.flat(part)
    total = (np.zeros(1, np.int64), np.full(1, -1), np.full(1, -1), np.zeros(1, np.int64), np.array([np.count_nonzero(whole == 10) + len(part)]))
    found = entities(part)
    some = [i for i, x in enumerate(found) if x]
    if not some:
        return total
    texts = part.take(pa.array(some))
    buf, offsets = T.flat(texts)
    es, ee, kind, group, value, own = [], [], [], [], [], []
    for o, (i, text) in enumerate(zip(some, texts.to_pylist(), strict=True)):
        points = np.array([x[1:] for x in found[i]], np.int64)
        at = _byte_places(buf[offsets[o] : offsets[o + 1]], points) + offsets[o]
        es.append(at[:, 0])
        ee.append(at[:, 1])
        kind += [ALL_KINDS.index(k) for k, _, _ in found[i]]
        group += [_class(k, text[a:b]) for k, a, b in found[i]]
        value += [_hash(text[a:b]) for _, a, b in found[i]]
        own += [o] * len(at)
    es, ee, kind, group, mark, own = np.concatenate(es), np.concatenate(ee), np.array(kind), np.array(group, np.int64), np.array(value, np.int64), np.array(own)
    ts, te = _terms(buf, offsets)
    h = T.xxh64(T.lowered(buf), ts, te)
    breaks = np.flatnonzero(buf == 10)
    lines = np.searchsorted(breaks, ts) + T.owners(ts, offsets)
    cover = np.zeros(len(buf) + 1, np.int64)
    np.add.at(cover, es, 1)
    np.add.at(cover, ee, -1)
    inside = np.concatenate([[0], np.cumsum(np.cumsum(cover)[:-1] > 0)])
    free = inside[te] == inside[ts]
    fs, fh = ts[free], h[free]
    # the free terms around each entity, in its line
    k = np.searchsorted(breaks, es)
    line = k + own
    begin = np.maximum(offsets[own], np.where(k > 0, breaks[np.maximum(k, 1) - 1] + 1, 0) if len(breaks) else 0)
    end = np.minimum(offsets[own + 1], np.append(breaks, len(buf))[k])
    left, right = np.searchsorted(fs, es), np.searchsorted(fs, ee)
    lo, hi = np.maximum(left - NEAR, np.searchsorted(fs, begin)), np.minimum(right + NEAR, np.searchsorted(fs, end))
    lo, hi = np.minimum(lo, left), np.maximum(hi, right)
    many = hi - lo
    j = np.repeat(np.arange(len(es)), many)
    near = np.repeat(lo, many) + np.arange(len(j)) - np.repeat(np.cumsum(many) - many, many)
    term = np.concatenate([fh[near].view(np.int64)] * 2 + [np.zeros(2 * len(es), np.int64)])
    cls = np.concatenate([kind[j], group[j], kind, group])
    kinds, at, marks = np.concatenate([kind[j], kind[j], kind, kind]), np.concatenate([line[j], line[j], line, line]), np.concatenate([mark[j], mark[j], mark, mark])
    order = np.lexsort((marks, at, cls, term))  # a line counts once for a term and a class
    order = order[_first(term[order], cls[order], at[order])]
    term, cls, kinds, marks = term[order], cls[order], kinds[order], marks[order]
    order = np.lexsort((marks, cls, term))
    term, cls, kinds, marks = term[order], cls[order], kinds[order], marks[order]
    heads = np.flatnonzero(_first(term, cls, marks))
    rows = (term[heads], cls[heads], kinds[heads], marks[heads], np.diff(np.append(heads, len(term))))
    order = np.lexsort((lines, h))
    held, count = np.unique(h[order][_first(h[order], lines[order])], return_counts=True)
    known = np.isin(held.view(np.int64), term)
    held, count = held[known].view(np.int64), count[known]
    return tuple(np.concatenate(x) for x in zip(total, rows, (held, np.full(len(held), -2), np.full(len(held), -2), np.zeros(len(held), np.int64), count), strict=True))


def _line_counts(docs: DataFrame, wanted: np.ndarray | None) -> DataFrame:
    """(term, lines): lines that hold each term, of the wanted (sorted) hashes only, if given."""
    sent = docs.sparkSession.sparkContext.broadcast(wanted)

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep = sent.value
        for batch in it:
            for _, _, part in T.slices(column(batch, "text")):
                buf, offsets = T.flat(part)
                starts, ends = _terms(buf, offsets)
                h = T.xxh64(T.lowered(buf), starts, ends)
                line = np.searchsorted(np.flatnonzero(buf == 10), starts) + T.owners(starts, offsets)
                if keep is not None:
                    at = np.minimum(np.searchsorted(keep, h), max(len(keep) - 1, 0))
                    on = keep[at] == h if len(keep) else np.zeros(len(h), bool)
                    h, line = h[on], line[on]
                order = np.lexsort((line, h))
                h, line = h[order], line[order]
                new = np.ones(len(h), bool)
                new[1:] = (h[1:] != h[:-1]) | (line[1:] != line[:-1])
                keys, counts = np.unique(h[new], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(counts)], names=["term", "lines"])

    return docs.mapInArrow(run, "term bigint, lines bigint").groupBy("term").agg(F.sum("lines").alias("lines"))


def lexicon(docs: DataFrame, threshold: float = THRESHOLD, support: int = SUPPORT, sent: int = SENT_TERMS) -> DataFrame:
    """(term, kind, disclosure) of the disclosing terms of a corpus (column text), by the class each reveals most."""
    texts = docs.select(F.col("text").cast("string").alias("text"))

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for _, _, part in T.slices(column(batch, "text")):
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in _evidence(part)], names=["term", "cls", "kind", "mark", "n"])

    rows = texts.mapInArrow(run, "term bigint, cls bigint, kind bigint, mark bigint, n bigint")
    seen = shared_table(rows.groupBy("term", "cls", "kind", "mark").agg(F.sum("n").alias("n")).groupBy("term", "cls", "kind").agg(F.count("*").alias("support"), F.sum("n").alias("n")), "terms")
    lines = seen.where("kind = -1").agg(F.coalesce(F.sum("n"), F.lit(1))).first()[0]
    prior = F.least(F.col("held") / F.lit(float(lines)), F.lit(0.999999))

    def disclosure(among: str):
        share = F.least(F.lit(1.0), F.col("n") / F.greatest(among, F.col("n")))
        return F.log(share / prior) / -F.log(prior)

    classes = seen.where("kind >= 0 and term = 0").select("cls", F.col("n").alias("held"))
    near = seen.where("kind = -2").select("term", F.col("n").alias("least"))
    seen = seen.where((F.col("term") != 0) & (F.col("kind") >= 0) & (F.col("support") >= support)).join(near, "term")
    chosen = shared_table(lookup(seen, classes, "cls", how="inner").where(disclosure("least") >= threshold), "chosen")
    wanted = None
    if chosen.select("term").distinct().limit(sent + 1).count() <= sent:
        wanted = np.sort(chosen.select("term").distinct().toArrow().column("term").to_numpy().view(np.uint64))
    found = chosen.join(_line_counts(texts, wanted), "term").select("term", "kind", disclosure("lines").alias("disclosure")).where(F.col("disclosure") >= threshold)
    return found.groupBy("term").agg(F.max(F.struct("disclosure", (-F.col("kind")).alias("k"))).alias("m")).select("term", (-F.col("m.k")).alias("kind"), "m.disclosure")


class Sanitiser:
    """Disclosing terms as sorted arrays of hashes, kinds and disclosures."""

    def __init__(self, term: np.ndarray, kind: np.ndarray, value: np.ndarray):
        keys = np.asarray(term, np.int64).view(np.uint64)
        order = np.argsort(keys)
        self.keys, self.kind, self.value = keys[order], np.asarray(kind, np.int8)[order], np.asarray(value, np.float64)[order]

    def hits(self, part: pa.Array) -> list[list[tuple[int, int, int, float]]]:
        """(start, end, kind, disclosure) of the disclosing terms of each text, in code points."""
        out: list[list[tuple[int, int, int, float]]] = [[] for _ in range(len(part))]
        if not len(self.keys):
            return out
        buf, offsets = T.flat(part)
        ts, te = _terms(buf, offsets)
        h = T.xxh64(T.lowered(buf), ts, te)
        at = np.minimum(np.searchsorted(self.keys, h), len(self.keys) - 1)
        on = np.flatnonzero(self.keys[at] == h)
        if len(on):
            before = np.concatenate([[0], np.cumsum((buf & 0xC0) != 0x80)])
            own = T.owners(ts[on], offsets)
            base = before[offsets[own]]
            for o, a, b, k, v in zip(own.tolist(), (before[ts[on]] - base).tolist(), (before[te[on]] - base).tolist(), self.kind[at[on]].tolist(), self.value[at[on]].tolist(), strict=True):
                out[o].append((a, b, k, v))
        return out


def _outside(hits: list[tuple[int, int, int, float]], taken: list[tuple[str, int, int]]) -> list[tuple[int, int, int, float]]:
    """Terms that no entity reaches into; both are sorted and swept once."""
    spans, out, i, reach = sorted((a, b) for _, a, b in taken), [], 0, 0
    for hit in hits:
        while i < len(spans) and spans[i][0] < hit[1]:
            reach = max(reach, spans[i][1])
            i += 1
        if reach <= hit[0]:
            out.append(hit)
    return out


def clean(text: str, found: list[tuple[str, int, int]], terms: list[tuple[int, int, int, float]], remove: float = REMOVE) -> str:
    """The text with entities and disclosing terms replaced by their kind or removed."""
    parts = [(a, b, f"[{k}]") for k, a, b in found] + [(a, b, "" if v >= remove else f"<{ALL_KINDS[k]}>") for a, b, k, v in terms]
    out, at = [], 0
    for a, b, instead in sorted(parts):
        if a >= at:
            out += [text[at:a], instead]
        at = max(at, b)
    return "".join([*out, text[at:]])


def _joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def _own_terms(src: DataFrame, lex: DataFrame) -> DataFrame:
    """Documents with the rows of the lexicon that they hold, for lexicons too large to be sent."""
    keyed = shared_table(src.withColumn("row", F.monotonically_increasing_id()), "keyed")

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for a, b, part in T.slices(column(batch, "text")):
                buf, offsets = T.flat(part)
                ts, te = _terms(buf, offsets)
                h, own = T.xxh64(T.lowered(buf), ts, te), T.owners(ts, offsets)
                order = np.lexsort((h, own))
                order = order[_first(h[order], own[order])]
                yield pa.RecordBatch.from_arrays([column(batch, "row").slice(a, b - a).take(pa.array(own[order])), pa.array(h[order].view(np.int64))], names=["row", "term"])

    pairs = shared_table(keyed.select("row", "text").mapInArrow(run, "row bigint, term bigint"), "pairs")
    held = lookup(pairs, lex.select("term", F.struct("term", "kind", "disclosure").alias("hit")), "term", how="inner")
    own = held.groupBy("row").agg(F.collect_list("hit").alias("hits"))  # at most the distinct terms of a text
    return keyed.join(own, "row", "left").drop("row")


def sanitised(docs: DataFrame, threshold: float = THRESHOLD, support: int = SUPPORT, sent: int = SENT_TERMS) -> DataFrame:
    """doc_id, counts of entities, digests, all spans (kinds ``secret`` and ``term`` last) and the sanitised text."""
    src = docs.select("doc_id", F.col("text").cast("string").alias("text"))
    lex = shared_table(lexicon(src, threshold, support, sent), "lexicon")
    if lex.count() <= sent:
        t = lex.toArrow()
        held = docs.sparkSession.sparkContext.broadcast(Sanitiser(*(t.column(c).to_numpy() for c in ("term", "kind", "disclosure"))))
    else:
        held, src = None, _own_terms(src, lex)
    names = [*(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_secret", "n_terms", "n_found", "clean_text"]

    def hits_of(cut: pa.RecordBatch, part: pa.Array) -> list:
        if held is not None:
            return held.value.hits(part)
        own = [x or [] for x in column(cut, "hits").to_pylist()]
        return [Sanitiser(*([y[c] for y in x] for c in ("term", "kind", "disclosure"))).hits(part.slice(i, 1))[0] for i, x in enumerate(own)]

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for a, b, part in T.slices(column(batch, "text")):
                rows = []
                for text, found, hits in zip(part.to_pylist(), entities(part), hits_of(batch.slice(a, b - a), part), strict=True):
                    text = text or ""
                    base = [x for x in found if x[0] != "secret"]
                    terms = _outside(hits, found)
                    said, all_ = _joined(base), _joined([*found, *(("term", x, y) for x, y, *_ in terms)])
                    rows.append((*(sum(k == x[0] for x in base) for k in KINDS), hashlib.sha256(said.encode()).hexdigest(), all_, len(found) - len(base), len(terms), len(found) + len(terms), clean(text, found, terms) if found or terms else text))
                yield pa.RecordBatch.from_arrays([column(batch, "doc_id").slice(a, b - a), *map(pa.array, zip(*rows, strict=True))], names=["doc_id", *names])

    kinds = ", ".join(f"n_{k} bigint" for k in KINDS)
    return src.mapInArrow(run, f"doc_id {src.schema['doc_id'].dataType.simpleString()}, {kinds}, base_sha256 string, spans string, n_secret bigint, n_terms bigint, n_found bigint, clean_text string")


def as_query(docs: DataFrame) -> DataFrame:
    """The digest columns of the registered query."""
    return sanitised(docs).select("doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_secret", "n_terms", "n_found", F.sha2("clean_text", 256).alias("clean_sha256"))
