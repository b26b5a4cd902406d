"""Column expressions that several operators share; all stay in the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def dot(a: str, b: str) -> Column:
    """Inner product of two arrays, summed from the left in double precision."""
    return F.aggregate(F.zip_with(F.col(a).cast("array<double>"), F.col(b).cast("array<double>"), lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def cosine(a: str, b: str) -> Column:
    return dot(a, b) / (F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def host(url: str) -> Column:
    return F.lower(F.regexp_extract(F.col(url), r"^[A-Za-z]+://([^/:?#]+)", 1))


def bucket_of(key: str, buckets: int) -> Column:
    """The bucket of a key, by a whole number that other engines compute too."""
    return F.pmod(F.col(key) * 7919, F.lit(buckets))
