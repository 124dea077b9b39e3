"""Canonical values, attributes of semi-structured text, vector similarity."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def normalize_value(c: Column) -> Column:
    """Lower case, runs of anything but letters and digits as one blank, trimmed."""
    return F.trim(F.regexp_replace(F.lower(c), "[^\\p{L}\\p{N}]+", " "))


def json_attr(c: Column, name: str) -> Column:
    return F.get_json_object(c, f"$.{name}")


def extract_links(html: Column) -> Column:
    """The targets of all href attributes, as an array."""
    return F.regexp_extract_all(html, F.lit('href="([^"]*)"'), F.lit(1))


def host_of(url: Column) -> Column:
    return F.regexp_extract(url, "://([^/?#]*)", 1)


def cosine(a: Column, b: Column) -> Column:
    """Cosine of two numeric arrays, inside the JVM."""
    dot = F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
    norm = lambda v: F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")))
    return F.try_divide(dot, norm(a) * norm(b))


def sign_bits(v: Column, n: int = 8) -> Column:
    return F.array_join(F.transform(F.slice(v, 1, n), lambda x: F.when(x < 0, "-").otherwise("+")), "")
