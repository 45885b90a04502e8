"""Functions of bags of scores, with the properties that rewrite rules rely on.

``c1``: a larger single member never gives a smaller value; ``strict``: it always gives a larger one.
``c2``: adding the same members to two bags keeps their order, for ``any`` bags, bags of ``equal_size``,
``singleton`` bags, or ``none``.  ``inflationary``: adding members never lowers the value.  ``on_pairs``:
over two members the value does not fall when a member rises.
"""

from __future__ import annotations

import statistics
from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class BagFn:
    name: str
    plain: Callable[[Sequence[float]], float]
    column: Callable[[Column], Column]
    digest: Callable[[Column], Column] | None = None  # of a struct (n, sum, min, max)
    c1: bool = True
    strict: bool = True
    c2: str = "none"
    inflationary: bool = False
    on_pairs: bool = True
    pair: Callable[[Column, Column], Column] | None = None
    floor: Callable[[float, float], float] | None = None  # (bound, best value of the other side) -> least own value

    def __call__(self, bag: Sequence[float]) -> float:
        return self.plain(bag)

    def of_pair(self, a: Column, b: Column) -> Column:
        return self.pair(a, b) if self.pair else self.column(F.array(a, b))


def _total(b: Column) -> Column:
    return F.aggregate(b, F.lit(0.0), lambda s, x: s + x)


MIN = BagFn("min", min, F.array_min, lambda d: d["min"], c2="any", pair=F.least, floor=lambda lb, other: lb)
MAX = BagFn("max", max, F.array_max, lambda d: d["max"], c2="any", inflationary=True, pair=F.greatest)
AVG = BagFn("avg", lambda b: sum(sorted(b)) / len(b), lambda b: _total(b) / F.size(b), lambda d: d["sum"] / d["n"], c2="equal_size", pair=lambda a, b: (a + b) / 2, floor=lambda lb, other: 2 * lb - other)
SUM = BagFn("sum", lambda b: sum(sorted(b)), _total, lambda d: d["sum"], c2="any", inflationary=True, pair=lambda a, b: a + b, floor=lambda lb, other: lb - other)  # of non-negative members
COUNT = BagFn("count", lambda b: float(len(b)), lambda b: F.size(b).cast("double"), lambda d: d["n"].cast("double"), strict=False, c2="none", on_pairs=True)
MEDIAN = BagFn("median", statistics.median, lambda b: (F.element_at(F.array_sort(b), F.floor((F.size(b) + 1) / 2).cast("int")) + F.element_at(F.array_sort(b), F.floor((F.size(b) + 2) / 2).cast("int"))) / 2)


def mid(c: float = 2.0) -> BagFn:
    return BagFn(f"mid{c:g}", lambda b: (max(b) + min(b)) / c, lambda b: (F.array_max(b) + F.array_min(b)) / c, lambda d: (d["max"] + d["min"]) / c, c2="singleton", pair=lambda a, b: (a + b) / c, floor=lambda lb, other: c * lb - other)


def scaled_max(c: float) -> BagFn:
    return BagFn(f"max*{c:g}", lambda b: c * max(b), lambda b: c * F.array_max(b), lambda d: c * d["max"], c2="any", inflationary=True, pair=lambda a, b: c * F.greatest(a, b))


def scaled_min(c: float) -> BagFn:
    return BagFn(f"min*{c:g}", lambda b: c * min(b), lambda b: c * F.array_min(b), lambda d: c * d["min"], c2="any", pair=lambda a, b: c * F.least(a, b), floor=lambda lb, other: lb / c)


def power_max(base: float) -> BagFn:
    return BagFn(f"{base:g}^max", lambda b: base ** max(b), lambda b: F.pow(F.lit(base), F.array_max(b)), lambda d: F.pow(F.lit(base), d["max"]), c2="any", inflationary=True)


def constant(c: float) -> BagFn:
    return BagFn(f"const{c:g}", lambda b: float(c), lambda b: F.lit(float(c)), lambda d: F.lit(float(c)), strict=False, c2="any", inflationary=True)


#: Of the only member of a bag: valid for singletons alone.
ONLY = BagFn("only", lambda b: b[0], lambda b: F.element_at(b, 1), lambda d: d["max"], c2="singleton")
HALF = BagFn("half", lambda b: b[0] / 2, lambda b: F.element_at(b, 1) / 2, lambda d: d["max"] / 2, c2="singleton")

REGISTRY: dict[str, BagFn] = {f.name: f for f in (MIN, MAX, AVG, SUM, COUNT, MEDIAN, ONLY, HALF, mid(2), scaled_max(0.5), scaled_min(0.5), power_max(2), constant(1))}


def register(name: str, plain: Callable, column: Callable[[Column], Column], **flags) -> BagFn:
    """A function of the user's; without flags no rule applies to it."""
    REGISTRY[name] = BagFn(name, plain, column, **({"c1": False, "strict": False, "on_pairs": False} | flags))
    return REGISTRY[name]


def invert_bounds(g: BagFn, lb: float, best1: float, best2: float) -> tuple[float | None, float | None]:
    """Floors under which no member of either side can take part in a pair of value ``lb``; None: no floor.

    Lowered a little, so that rounding never loses a pair.
    """
    if not g.floor or not g.on_pairs:
        return None, None
    return g.floor(lb, best2) - 1e-9 * max(1.0, abs(lb)), g.floor(lb, best1) - 1e-9 * max(1.0, abs(lb))


@dataclass(frozen=True)
class ScoreMap:
    """f of an abstraction: an engine's raw vector to one similarity."""

    name: str
    column: Callable[[Column], Column]
    plain: Callable[[Sequence[float]], float]
    order_preserving: bool = True
    direction: int = 1
    best: float | None = None  # the most it gives for scores of 0 to 100; None: not declared


PERCENT = ScoreMap("percent", lambda r: F.element_at(r, 1) / 100, lambda r: r[0] / 100, best=1.0)
IDENTITY = ScoreMap("identity", lambda r: F.element_at(r, 1), lambda r: r[0])
VECTOR_SUM = ScoreMap("vector_sum", _total, sum, order_preserving=False)
FROM_DISTANCE = ScoreMap("from_distance", lambda r: 1 / (1 + F.element_at(r, 1)), lambda r: 1 / (1 + r[0]), direction=-1)


def scale(a: float) -> ScoreMap:
    return ScoreMap(f"scale{a:g}", lambda r: F.element_at(r, 1) * a, lambda r: r[0] * a, order_preserving=a > 0)


def from_rank(size: int) -> ScoreMap:
    return ScoreMap("from_rank", lambda r: 1 - (F.element_at(r, 1) - 1) / size, lambda r: 1 - (r[0] - 1) / size)
