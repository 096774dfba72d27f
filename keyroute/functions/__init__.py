"""Scalar function families, as named column sets."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def string_family(c: str) -> dict[str, Column]:
    s = F.col(c)
    return {
        "up": F.upper(s), "low": F.lower(s), "cut": F.substring(s, 2, 4), "joined": F.concat_ws("-", s, F.lit("x")), "trimmed": F.trim(F.concat(F.lit("  "), s)),
        "len": F.length(s).cast("long"), "has_a": s.like("%a%"), "digits": F.regexp_extract(s, "([0-9]+)", 1), "first_word": F.split(s, " ")[0], "padded": F.lpad(s, 24, "*"),
    }


def date_family(c: str) -> dict[str, Column]:
    d = F.col(c)
    return {
        "y": F.year(d).cast("long"), "m": F.month(d).cast("long"), "month_start": F.trunc(d, "month"), "days_since": F.datediff(d, F.lit("1992-01-01").cast("date")).cast("long"),
        "later": F.date_add(d, 30), "q": F.quarter(d).cast("long"), "dom": F.dayofmonth(d).cast("long"), "next_year": F.add_months(d, 12),
    }


def math_family(a: str, b: str) -> dict[str, Column]:
    x, y = F.col(a), F.col(b)
    return {
        "rounded": F.round(x * (1 - y), 6), "down": F.floor(x).cast("long"), "up": F.ceil(x).cast("long"), "size": F.abs(-x), "log": F.round(F.log(x), 6),
        "squared": F.round(F.pow(y, F.lit(2)), 8), "rest": F.pmod(F.floor(x).cast("long"), F.lit(97)), "bucket": F.width_bucket(x, F.lit(0.0), F.lit(100000.0), F.lit(10)).cast("long"),
        "most": F.greatest(x, y), "least": F.least(x, y),
    }


def array_family(c: str) -> dict[str, Column]:
    a = F.col(c)
    return {
        "positive": F.size(F.filter(a, lambda v: v > 0)).cast("long"), "total": F.round(F.aggregate(F.transform(a, lambda v: v.cast("double")), F.lit(0.0), lambda s, v: s + v), 4),
        "largest": F.array_max(a), "smallest": F.element_at(F.array_sort(a), 1), "second": F.element_at(a, 2), "n": F.size(a).cast("long"),
    }


def map_family(key: str, value: str) -> dict[str, Column]:
    m = F.create_map(F.lit("key"), F.col(key).cast("string"), F.lit("value"), F.col(value).cast("string"))
    return {"keys": F.array_join(F.map_keys(m), ","), "key_text": F.element_at(m, "key"), "value_text": m["value"], "absent": F.try_element_at(m, F.lit("none")), "entries": F.size(F.map_entries(m)).cast("long")}


def json_family(c: str, field: str, schema: str) -> dict[str, Column]:
    parsed = F.from_json(F.col(c), schema)
    return {"raw": F.get_json_object(F.col(c), f"$.{field}"), "parsed": parsed[field].cast("string"), "again": F.get_json_object(F.to_json(parsed), f"$.{field}")}


def null_family(c: str, when: Column) -> dict[str, Column]:
    v = F.when(~when, F.col(c))
    return {"value": v, "filled": F.coalesce(v, F.lit(-1.0)), "is_missing": v.isNull(), "kind": F.when(v.isNull(), "none").when(v > 100_000, "high").otherwise("low"), "nullified": F.nullif(F.col(c), F.lit(0.0))}
