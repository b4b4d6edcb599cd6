"""Request fingerprints: the essential fields, written so that no two field lists read alike, and hashed."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F


def encoded(col: Column) -> Column:
    """Length, colon, value; null is `-1:`. Concatenations of these are injective."""
    c = col.cast("string")
    return F.coalesce(F.concat(F.length(c).cast("string"), F.lit(":"), c), F.lit("-1:"))


def canonical_context(context: Column) -> Column:
    """An array of (key, value) as text, in order of key and value, duplicates kept."""
    return F.array_join(F.transform(F.array_sort(context), lambda p: F.concat(encoded(p["key"]), encoded(p["value"]))), "")


def fingerprint(fields: Sequence[Column], model: Column, rater: Column) -> Column:
    """The lookup key: the model and rater identities come first, so a new model never finds an old model's rating."""
    return F.sha2(F.concat(*[encoded(c) for c in (model, rater, *fields)]), 256)


def compact_key(key: Column) -> Column:
    """The first 60 bits of a lookup key, for sorting and bucketing; equality must still compare the full key."""
    return F.conv(F.substring(key, 1, 15), 16, 10).cast("long")


def sql_encoded(expr: str) -> str:
    return f"coalesce(length(CAST({expr} AS VARCHAR)) || ':' || CAST({expr} AS VARCHAR), '-1:')"


def sql_fingerprint(fields: Sequence[str], model: str, rater: str) -> str:
    return "sha256(" + " || ".join(sql_encoded(x) for x in (model, rater, *fields)) + ")"
