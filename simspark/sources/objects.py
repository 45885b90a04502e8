"""Generic objects: a template and properties whose values are sets (an interval, some members, a vector).

Column form (plain typed columns) is what engines read fastest; this form is for databases whose
properties are known only at run time.
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from simspark.sources.engines import Engine

VALUE = "struct<lo: double, hi: double, members: array<string>, vec: array<double>>"
OBJECT = f"o_id bigint, template struct<keywords: array<string>, conditions: array<struct<attr: string, op: string, val: string>>>, props map<string, {VALUE}>"


@dataclass(frozen=True)
class Property:
    """kind: numeric, interval, wordset, category, vector or timestamp."""

    prop_id: str
    domain: str
    kind: str


def _value(kind: str, *cols: Column) -> Column:
    none = F.lit(None)
    lo = hi = members = vec = none
    if kind == "numeric":
        lo = hi = cols[0]
    elif kind == "timestamp":
        lo = hi = F.unix_timestamp(cols[0])
    elif kind == "interval":
        lo, hi = cols
    elif kind == "category":
        members = F.array(cols[0])
    elif kind == "wordset":
        members = F.array_sort(F.array_distinct(cols[0]))
    elif kind == "vector":
        vec = cols[0]
    else:
        raise ValueError(f"unknown kind {kind}")
    return F.struct(lo.cast("double").alias("lo"), hi.cast("double").alias("hi"), members.cast("array<string>").alias("members"), vec.cast("array<double>").alias("vec"))


def objects(df: DataFrame, key: str, props: Mapping[Property, tuple[Column, ...]], keywords: Column | None = None) -> DataFrame:
    """Rows of a table as generic objects."""
    entries = [x for p, cols in props.items() for x in (F.lit(p.prop_id), _value(p.kind, *cols))]
    template = F.struct((keywords if keywords is not None else F.array()).cast("array<string>").alias("keywords"), F.array().cast("array<struct<attr: string, op: string, val: string>>").alias("conditions"))
    return df.select(F.col(key).cast("long").alias("o_id"), template.alias("template"), F.create_map(*entries).alias("props"))


def property_engine(db: DataFrame, prop: Property, at: Mapping[str, object], span: float = 1.0, name: str | None = None) -> Engine:
    """Nearness on one property: gap of intervals, share of members in common; 0 where it is missing."""
    v = F.element_at("props", prop.prop_id)
    if prop.kind in ("numeric", "interval", "timestamp"):
        gap = F.greatest(F.lit(0.0), v["lo"] - at["hi"], F.lit(at["lo"]) - v["hi"])
        score = F.greatest(F.lit(0.0), 100.0 * (1.0 - gap / span))
    elif prop.kind in ("category", "wordset"):
        want = F.array(*map(F.lit, at["members"]))
        score = 100.0 * F.size(F.array_intersect(v["members"], want)) / F.greatest(F.size(F.array_union(v["members"], want)), F.lit(1))
    else:
        raise ValueError(f"no scoring for {prop.kind}")
    return Engine(name or prop.prop_id, db, "o_id", lambda _: F.coalesce(score, F.lit(0.0)), "q", frozenset({"objects"}))
