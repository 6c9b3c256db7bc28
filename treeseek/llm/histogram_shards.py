"""Sharding by histogram sort.

Rows are cut into contiguous key ranges of near equal bytes. Splitters are
found by counting, never by sorting: each round counts the exact bytes that
lie in equally wide bins of the key interval around each open splitter, then
narrows the interval to the bin that holds it, until the bytes below a
splitter are within tolerance of its target. Rows that share one key are cut
by their row number. Then the rows move once, to the range they belong to.

Defined results: a null text has size 1 and checksum 0; null keys sort first;
equal keys keep the order of their row numbers, repeated rows each have a place;
an empty table gives no rows. Extra columns are kept; those named ``size``,
``shard`` or ``slot`` come back as ``<name>_in``.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .cluster import stored
from .rows import MARK, numbered

_LEAST = -(1 << 63)
BINS = 1024
#: At most about this many counts reach the driver in a round.
MOST_COUNTS = 1 << 17


def size_of(text: Column) -> Column:
    """UTF-8 bytes of the text (null: none) plus one."""
    return (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("long")


@dataclass
class Splitter:
    """``key, row``: the first row that is not below; ``below``: exact bytes below it."""

    target: int
    key: int
    row: int
    below: int


def _below(value: Column, marks: list[Column], group: int = 64) -> Column:
    """How many of the sorted ``marks`` are at or below ``value``: two short scans of constants, no join."""
    if not marks:
        return F.lit(0)
    every = F.array(*marks)
    if len(marks) <= group:
        return F.size(F.filter(every, lambda m: m <= value))
    coarse = F.size(F.filter(F.array(*marks[::group]), lambda m: m <= value))
    fine = F.slice(every, (coarse - 1) * group + 1, F.lit(group))
    return F.when(coarse == 0, F.lit(0)).otherwise((coarse - 1) * group + F.size(F.filter(fine, lambda m: m <= value)))


def _long(v: int) -> Column:
    return F.lit(v).cast("long")


def _count(rows: DataFrame, axis: str, spans: list[tuple[int, int]], bins: int) -> list[dict[int, int]]:
    """Exact bytes in the bins of disjoint, sorted intervals: one pass, at most ``bins`` rows back for each interval."""
    value, widths = F.col(axis), [max(1, -(-(b - a + 1) // bins)) for a, b in spans]
    i = (_below(value, [_long(a) for a, _ in spans]) - 1).alias("i")
    inside = rows.where(value.between(_long(spans[0][0]), _long(spans[-1][1]))).select(i, value.alias("v"), "size")
    a, b, w = (F.get(F.array(*[_long(x) for x in xs]), F.col("i")) for xs in ([s[0] for s in spans], [s[1] for s in spans], widths))
    wide = "decimal(20,0)"
    k = F.floor((F.col("v").cast(wide) - a.cast(wide)) / w.cast(wide)).cast("long") if max(y - x for x, y in spans) >= 1 << 62 else F.floor((F.col("v") - a) / w).cast("long") if max(y - x for x, y in spans) < 1 << 50 else ((F.col("v") - a) - F.pmod(F.col("v") - a, w)) / w
    out: list[dict[int, int]] = [{} for _ in spans]
    for r in inside.where(F.col("v") <= b).groupBy("i", k.cast("long").alias("k")).agg(F.sum("size").alias("n")).collect():
        out[r["i"]][r["k"]] = r["n"]
    return out


def _narrow(rows: DataFrame, axis: str, goals: list[int], low: int, high: int, base: int, slack: int, bins: int) -> dict[int, tuple[int, int, bool]]:
    """For each goal of bytes a boundary value of ``axis``: (v, bytes below v, whether v meets the goal as well as whole values can).

    All goals share one histogram a round; only the bins in which open goals
    lie are cut again.
    """
    done: dict[int, tuple[int, int, bool]] = {}
    open_ = [(low, high, base, sorted(set(goals)))]
    while open_:
        todo: dict[tuple[int, int, int], list[int]] = {}
        each = max(8, min(bins, MOST_COUNTS // len(open_)))
        counted = _count(rows, axis, [(a, b) for a, b, _, _ in open_], each)
        for (a, b, under, want), counts in zip(open_, counted, strict=True):
            width = max(1, -(-(b - a + 1) // each))
            edges, total = [(a, under)], under
            for k in sorted(counts):
                if a + k * width > edges[-1][0]:
                    edges.append((a + k * width, total))
                total += counts[k]
                edges.append((min(a + (k + 1) * width, b + 1), total))
            for goal in want:
                at = max(i for i, (_, n) in enumerate(edges) if n <= goal)
                (v, n), after = edges[at], edges[at + 1] if at + 1 < len(edges) else None
                if after is None or goal - n <= slack:
                    done[goal] = (v, n, True)
                elif after[1] - goal <= slack:
                    done[goal] = (*after, True)
                elif width == 1:
                    done[goal] = (v, n, False)
                else:
                    todo.setdefault((v, after[0] - 1, n), []).append(goal)
        open_ = [(*k, todo[k]) for k in sorted(todo)]
    return done


def splitters(rows: DataFrame, ranges: int, tolerance: float = 0.01, bins: int = BINS) -> list[Splitter]:
    """``ranges - 1`` splitters of ``rows(key, row_no, size)`` into ranges of equal bytes.

    ``tolerance`` is the part of one range's bytes by which a splitter may miss
    its target; it is missed by more only where a single row is larger.
    """
    total, low, high = rows.agg(F.sum("size"), F.min("key"), F.max("key")).first()
    if total is None:
        return []
    slack = int(tolerance * total / ranges)
    goals = [total * i // ranges for i in range(1, ranges)]
    found = _narrow(rows, "key", goals, low, high, 0, slack, bins)
    hot: dict[int, list[int]] = {}
    for goal, (v, _, whole) in found.items():
        if not whole:
            hot.setdefault(v, []).append(goal)
    inner: dict[int, tuple[int, int]] = {}
    for v, want in hot.items():
        same = rows.where(F.col("key") == _long(v))
        first, last, n = same.agg(F.min("row_no"), F.max("row_no"), F.sum("size")).first()
        base = found[want[0]][1]
        if first == last:
            for goal in want:
                inner[goal] = (0, base) if 2 * (goal - base) <= n else (last + 1, base + n)
        else:
            inner |= {g: r[:2] for g, r in _narrow(same, "row_no", want, first, last, base, slack, bins).items()}
    return [Splitter(g, found[g][0], *inner[g]) if g in inner else Splitter(g, found[g][0], 0, found[g][1]) for g in goals]


def ranged(rows: DataFrame, cuts: list[Splitter], name: str) -> DataFrame:
    """``rows(key, row_no, ...)`` with the number of their range."""
    marks = [F.struct(_long(c.key).alias("key"), _long(c.row).alias("row_no")) for c in cuts]
    return rows.withColumn(name, _below(F.struct("key", "row_no"), marks).cast("int"))


def place(rows: DataFrame, cuts: list[Splitter], ranges: int, shards: int) -> DataFrame:
    """Add ``shard`` and ``slot`` to ``rows(key, row_no, ...)``: the one exchange.

    ``slot`` counts from 0 in key order inside a shard, from the number of rows
    in its earlier ranges plus the rank inside the row's range.
    """
    rows = ranged(rows, cuts, "__range")
    counts = {r["__range"]: r["n"] for r in rows.groupBy("__range").agg(F.count("*").alias("n")).collect()}
    each, base, seen = ranges // shards, [], 0
    for k in range(ranges):
        seen = 0 if k % each == 0 else seen
        base.append(seen)
        seen += counts.get(k, 0)
    order = Window.partitionBy("__range").orderBy("key", "row_no")
    offset = F.get(F.array(*[_long(x) for x in base]), F.col("__range"))
    return rows.withColumns({"shard": F.floor(F.col("__range") / each).cast("int"), "slot": (offset + F.row_number().over(order) - 1).cast("long")}).drop("__range")


def measured(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``key`` (null id: least), ``row_no``, ``size`` and ``row`` (all columns of ``docs``) for every row."""
    rows = numbered(docs)
    key = F.coalesce(F.col(f"`{doc_id}`").cast("long"), F.lit(_LEAST + 1))
    return rows.select(key.alias("key"), F.col(MARK).alias("row_no"), size_of(F.col(f"`{text}`")).alias("size"), F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"))


def shard(docs: DataFrame, shards: int = 8, tolerance: float = 0.01, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """All rows with ``size, shard, slot``."""
    spark = docs.sparkSession
    rows = measured(docs, doc_id, text)
    slim = stored(rows.select("key", "row_no", "size"), "sizes")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ranges = shards * max(1, -(-min(parts, 4096) // shards))
    placed = place(rows, splitters(slim, ranges, tolerance), ranges, shards)
    own = [F.col("row").getField(c).alias(f"{c}_in" if c.lower() in ("size", "shard", "slot") else c) for c in docs.columns]
    return placed.select(*own, "size", "shard", "slot")


def write_shards(docs: DataFrame, path: str, shards: int = 8, **how) -> DataFrame:
    """Write the rows below ``path/shard=k``, by slot inside each file and without another exchange; the rows as read back."""
    placed = shard(docs, shards, **how)
    placed.sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
    return docs.sparkSession.read.schema(placed.schema).parquet(path)
