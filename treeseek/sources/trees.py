"""Corpora as node rows: ``doc_id, dewey, tag, attrs, text, onto``.

Trees are flattened with windows and unions of declared shape; only free markup
(XML and HTML text) goes through a Python table function, Arrow-batched.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import EXCLUDED, code_ref, node_text, tokens
from .ontology import NATION, PART, SUPPLIER, ConceptGraph, concept_id
from .tables import Tables

ITEM_ORDER = ["l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
NODES = "doc_id long, dewey array<long>, tag string, attrs map<string,string>, text string, onto struct<system:string,concept:long>"


def _onto(concept: Column | None, system: str = "catalog") -> Column:
    kind = "struct<system:string,concept:long>"
    return (F.lit(None) if concept is None else F.when(concept.isNotNull(), F.struct(F.lit(system).alias("system"), concept.cast("long").alias("concept")))).cast(kind)


def _node(doc: str, path: list, tag: str, text: Column, onto: Column, attrs: Column | None = None) -> Column:
    return F.struct(
        F.col(doc).cast("long").alias("doc_id"), F.array(*[F.col(x).cast("long") if isinstance(x, str) else F.lit(x).cast("long") for x in path]).alias("dewey"),
        F.lit(tag).alias("tag"), (attrs if attrs is not None else F.lit(None)).cast("map<string,string>").alias("attrs"), text.alias("text"), onto.alias("onto"),
    )


def from_star(t: Tables) -> DataFrame:
    """One tree for each customer: orders, their items, each with a product and a supplier."""
    customers = t.customer.select(_node("c_custkey", ["c_custkey"], "customer", F.concat_ws(" ", F.lit("customer"), "c_name", "c_mktsegment"), _onto(concept_id(NATION, F.col("c_nationkey")))).alias("n")).select("n.*")
    by_customer = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    orders = t.orders.select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority").withColumn("i", F.row_number().over(by_customer) - 1)
    order_nodes = orders.select(_node("o_custkey", ["o_custkey", "i"], "order", F.concat_ws(" ", F.lit("order"), "o_orderstatus", "o_orderpriority"), _onto(None)).alias("n")).select("n.*")
    by_order = Window.partitionBy("l_orderkey").orderBy(*ITEM_ORDER)
    items = t.lineitem.withColumn("j", F.row_number().over(by_order) - 1).select("l_orderkey", "l_partkey", "l_suppkey", "l_returnflag", "l_linestatus", "j")
    full = items.join(orders.select("o_orderkey", "o_custkey", "i"), items.l_orderkey == F.col("o_orderkey"))
    full = full.join(t.part.select("p_partkey", "p_name"), F.col("l_partkey") == F.col("p_partkey")).join(t.supplier.select("s_suppkey", "s_name"), F.col("l_suppkey") == F.col("s_suppkey"))
    three = F.array(
        _node("o_custkey", ["o_custkey", "i", "j"], "item", F.concat_ws(" ", F.lit("item"), "l_returnflag", "l_linestatus"), _onto(None)),
        _node("o_custkey", ["o_custkey", "i", "j", 0], "product", F.concat_ws(" ", F.lit("product"), "p_name"), _onto(concept_id(PART, F.col("l_partkey")))),
        _node("o_custkey", ["o_custkey", "i", "j", 1], "supplier", F.concat_ws(" ", F.lit("supplier"), "s_name"), _onto(concept_id(SUPPLIER, F.col("l_suppkey")))),
    )
    return customers.unionByName(order_nodes).unionByName(full.select(F.inline(three)))


def from_lines(t: Tables) -> DataFrame:
    """One tree for each document; child i is its i-th line."""
    lines = F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n"))
    roots = t.documents.select(_node("doc_id", ["doc_id"], "document", F.concat_ws(" ", "lang", "source"), _onto(None)).alias("n")).select("n.*")
    children = t.documents.select("doc_id", lines.alias("i", "line")).select(_node("doc_id", ["doc_id", "i"], "line", F.col("line"), _onto(None)).alias("n")).select("n.*")
    return roots.unionByName(children)


def from_threads(t: Tables, speakers: ConceptGraph | None = None) -> DataFrame:
    """One tree for each conversation; children are its turns by rank. With a graph of speakers a turn cites the concept of its role."""
    ranked = t.conversations.withColumn("i", F.row_number().over(Window.partitionBy("conv_id").orderBy("turn", "role", "text")) - 1)
    roots = t.conversations.select("conv_id").distinct().select(_node("conv_id", ["conv_id"], "conversation", F.lit("conversation"), _onto(None)).alias("n")).select("n.*")
    turns = ranked.select(_node("conv_id", ["conv_id", "i"], "turn", F.concat_ws(" ", "role", "text"), _onto(None)).alias("n")).select("n.*")
    if speakers is not None:
        who = speakers.concepts.select(F.col("name").alias("__role"), F.struct("system", "concept").alias("__onto"))
        cited = turns.withColumn("__role", F.split("text", " ")[0]).join(F.broadcast(who), "__role", "left")
        turns = cited.withColumn("onto", F.col("__onto")).select(*roots.columns)
    return roots.unionByName(turns)


def from_events(events: DataFrame) -> DataFrame:
    """One tree for each user; children are events in time order."""
    ranked = events.withColumn("i", F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id")) - 1)
    roots = events.select("user_id").distinct().select(_node("user_id", ["user_id"], "user", F.lit("user"), _onto(None)).alias("n")).select("n.*")
    children = ranked.select(_node("user_id", ["user_id", "i"], "event", F.concat_ws(" ", F.lit("event"), "event_type"), _onto(None)).alias("n")).select("n.*")
    return roots.unionByName(children)


VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset("address article aside blockquote body div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr li main nav ol p pre section table ul".split())
_MARK = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][\w:.-]*)((?:[^'\">]|\"[^\"]*\"|'[^']*')*)(?:>|\Z)", re.S)
_ATTR = re.compile(r"([\w:.-]+)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))")


def markup_tree(text: str | None, is_html: bool) -> Iterator[tuple[list[int], str, dict[str, str], str]]:
    """(ordinals, tag, attributes, own text) of each element of lenient markup.

    Void tags open no level (HTML); raw text stays raw up to its own close tag;
    a block closes an open ``p``; a close tag closes up to its nearest open
    match or is ignored; the end closes everything.
    """
    out: list[list] = []
    stack: list[tuple[int, int]] = []  # (element, children so far)
    tops = 0

    def say(piece: str) -> None:
        if stack and piece:
            out[stack[-1][0]][3].append(piece)

    text, at = text or "", 0
    while at < len(text):
        m = _MARK.search(text, at)
        say(text[at : m.start() if m else len(text)])
        if not m:
            break
        at = m.end()
        if m[2] is None:
            continue
        name = m[2].lower() if is_html else m[2]
        if m[1]:
            match = next((k for k in range(len(stack) - 1, -1, -1) if out[stack[k][0]][1] == name), None)
            if match is not None:
                del stack[match:]
            continue
        if is_html and name in BLOCK:
            match = next((k for k in range(len(stack) - 1, -1, -1) if out[stack[k][0]][1] == "p"), None)
            if match is not None:
                del stack[match:]
        if stack:
            top, n = stack[-1]
            path = [*out[top][0], n]
            stack[-1] = (top, n + 1)
        else:
            path, tops = [tops], tops + 1
        attributes = {k: entities.unescape(a or b or c or "") for k, a, b, c in _ATTR.findall(m[3])}
        out.append([path, name, attributes, []])
        if (is_html and name in VOID) or m[3].rstrip().endswith("/"):
            continue
        stack.append((len(out) - 1, 0))
        if is_html and name in ("script", "style"):
            end = re.compile(rf"</{name}\b[^>]*(?:>|\Z)", re.I).search(text, at)
            say(text[at : end.start() if end else len(text)])
            at = end.end() if end else len(text)
            stack.pop()
    for path, name, attributes, pieces in out:
        yield path, name, attributes, " ".join(entities.unescape("".join(pieces)).split())


def from_markup(df: DataFrame, doc: str, column: str, is_html: bool, exclude: frozenset[str] = EXCLUDED) -> DataFrame:
    """Node rows of a column of XML or HTML texts; the outermost element is the root."""
    shape = "doc_id long, path array<long>, tag string, attrs map<string,string>, content string"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [(d, p, n, list(a.items()), c) for d, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for p, n, a, c in markup_tree(x, is_html)]
            kinds = (pa.int64(), pa.list_(pa.int64()), pa.string(), pa.map_(pa.string(), pa.string()), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=["doc_id", "path", "tag", "attrs", "content"])

    found = df.select(F.col(doc).cast("long").alias("doc_id"), F.col(column).alias("x")).mapInArrow(run, shape)
    dewey = F.concat(F.array("doc_id"), F.when(F.col("path")[0] == 0, F.slice("path", 2, F.size("path"))).otherwise(F.col("path")))
    return found.select("doc_id", dewey.alias("dewey"), "tag", "attrs", node_text(F.col("tag"), F.col("attrs"), F.col("content"), exclude).alias("text"), code_ref(F.col("attrs")).alias("onto"))


def from_html(t: Tables) -> DataFrame:
    return from_markup(t.pages, "page_id", "html", True)


def from_xml(df: DataFrame, doc: str, column: str) -> DataFrame:
    return from_markup(df, doc, column, False)


def annotate(nodes: DataFrame, terms: DataFrame, system: str) -> DataFrame:
    """Give nodes without a reference that of the term their text equals (of several the least concept)."""
    known = terms.where(F.col("system") == system).groupBy(F.lower(F.trim("term")).alias("__value")).agg(F.min("concept").alias("__concept"))
    joined = nodes.withColumn("__value", F.lower(F.trim(F.col("text")))).join(known, "__value", "left")
    return joined.withColumn("onto", F.coalesce("onto", _onto(F.col("__concept"), system))).drop("__value", "__concept")


def with_tokens(nodes: DataFrame, stem: str = "none") -> DataFrame:
    return nodes.withColumn("tokens", tokens(F.col("text"), stem))
