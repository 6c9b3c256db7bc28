"""Dewey ids: arrays of the document id and child ordinals; array order is document order."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def as_text(d: Column) -> Column:
    return F.array_join(F.transform(d, lambda x: x.cast("string")), ".")


def parse(text: Column) -> Column:
    return F.transform(F.split(text, r"\."), lambda x: x.cast("long"))


def depth(d: Column) -> Column:
    return F.size(d)


def parent(d: Column) -> Column:
    return F.when(F.size(d) > 1, F.slice(d, 1, F.size(d) - 1))


def prefixes(d: Column) -> Column:
    """The id and all its ancestors, root first."""
    return F.transform(F.sequence(F.lit(1), F.size(d)), lambda i: F.slice(d, 1, i))


def is_prefix(a: Column, d: Column) -> Column:
    """Whether a is d or an ancestor of d."""
    return F.slice(d, 1, F.size(a)) == a


def is_ancestor(a: Column, d: Column) -> Column:
    return is_prefix(a, d) & (F.size(d) > F.size(a))


def lca(a: Column, b: Column) -> Column:
    """The longest common prefix."""
    same = F.zip_with(F.slice(a, 1, F.least(F.size(a), F.size(b))), F.slice(b, 1, F.least(F.size(a), F.size(b))), lambda x, y: x == y)
    first = F.array_position(same, False)
    return F.slice(a, 1, F.when(first == 0, F.size(same)).otherwise(first - 1).cast("int"))


def distance(a: Column, b: Column) -> Column:
    """Edges between two nodes of one tree."""
    return F.size(a) + F.size(b) - 2 * F.size(lca(a, b))


@F.udtf(returnType="depth int, node string")
class Ancestors:
    """Table function: a Dewey id's prefixes, root first, itself included."""

    def eval(self, dewey: list[int]) -> Iterator[tuple[int, str]]:
        for k in range(1, len(dewey) + 1):
            yield k, ".".join(map(str, dewey[:k]))


def register_sql(spark: SparkSession) -> None:
    """SQL functions that the optimizer inlines."""
    for sql in (
        "dewey_str(d ARRAY<BIGINT>) RETURNS STRING RETURN array_join(transform(d, x -> cast(x AS STRING)), '.')",
        "dewey_parse(s STRING) RETURNS ARRAY<BIGINT> RETURN transform(split(s, '[.]'), x -> cast(x AS BIGINT))",
        "dewey_is_prefix(a ARRAY<BIGINT>, d ARRAY<BIGINT>) RETURNS BOOLEAN RETURN slice(d, 1, size(a)) = a",
        "bm25(tf DOUBLE, df DOUBLE, n DOUBLE, len DOUBLE, avg DOUBLE) RETURNS DOUBLE RETURN ln(1 + (n - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * len / avg))",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {sql}")
