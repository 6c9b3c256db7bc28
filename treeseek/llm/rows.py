"""Row numbers that hold, and maps over one column that carry others whatever their names."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .cluster import stored

MARK = "__row_no"


def _plain_scan(df: DataFrame) -> bool:
    """Whether the rows come from files without a shuffle, so that every reading deals them alike."""
    todo = [df._jdf.queryExecution().optimizedPlan()]
    while todo:
        node = todo.pop()
        kind = node.nodeName()
        if kind == "LogicalRelation" or kind.startswith("Relation"):
            if not node.relation().getClass().getSimpleName().startswith("HadoopFsRelation") or node.relation().bucketSpec().isDefined():
                return False
        elif kind != "Project":
            return False
        children = node.children()
        todo += [children.apply(i) for i in range(children.size())]
    return True


def numbered(df: DataFrame, mark: str = MARK) -> DataFrame:
    """``df`` with a row number that is the same in every reading.

    Behind a shuffle two plans over the same frame may deal its rows
    differently, so their numbers must be written down once; a plain scan of
    files gives the same numbers again.
    """
    rows = df.withColumn(mark, F.monotonically_increasing_id())
    return rows if _plain_scan(df) else stored(rows, "numbered")


def mapped(docs: DataFrame, carry: list[str], given: Column, run: Callable[[pa.Array], Iterator[list[pa.Array]]], results: str) -> DataFrame:
    """``__carry`` (a struct of the columns ``carry``) and ``results`` for every row.

    ``run`` gets a batch of ``given`` and yields the results of consecutive
    rows of it, until it has given all.
    """
    names = ["__carry", *(r.split()[0] for r in results.split(", "))]
    kept = F.struct(*[F.col(f"`{c}`") for c in carry], F.lit(0).alias("__none")).alias("__carry")
    rows = docs.select(kept, given.alias("__given"))

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = 0
            for found in run(batch.column(1)):
                n = len(found[0])
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, n), *found], names=names)
                at += n

    return rows.mapInArrow(each, f"__carry {rows.schema['__carry'].dataType.simpleString()}, {results}")


def unpacked(df: DataFrame, carry: list[str], results: list[str]) -> DataFrame:
    """The carried columns beside the results; one that is named like a result comes back as ``<name>_in``."""
    taken = {r.lower() for r in results}
    names = {c: f"{c}_in" if c.lower() in taken else c for c in carry}
    return df.select(*[F.col("__carry").getField(c).alias(n) for c, n in names.items()], *[F.col(r) for r in results])
