"""Relational operators that users of the index need, as queries on the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..cluster import scratch
from ..functions import dewey as D
from ..functions.text import tokens
from ..operators import index
from ..operators import search as S
from ..params import Params
from ..sources import trees
from ..sources.tables import Tables
from ..streaming import events as E
from . import oracle as O

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Callable[[Tables], DataFrame]):
        QUERIES[name] = lambda spark, sf_dir: f(Tables(spark, sf_dir))
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return add


@query("rollup_nodes", "SELECT coalesce(r_name, '*') AS region, coalesce(n_name, '*') AS nation, coalesce(c_mktsegment, '*') AS segment, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name, c_mktsegment)")
def rollup_nodes(t):
    rows = t.customer.join(F.broadcast(t.nation), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t.region), F.col("n_regionkey") == F.col("r_regionkey"))
    star = lambda c, name: F.coalesce(c, F.lit("*")).alias(name)
    return rows.rollup("r_name", "n_name", "c_mktsegment").agg(F.count("*").alias("n")).select(star("r_name", "region"), star("n_name", "nation"), star("c_mktsegment", "segment"), "n")


@query("cube_parts", "SELECT coalesce(p_type, '*') AS type, coalesce(p_brand, '*') AS brand, coalesce(split_part(p_name, ' ', 2), '*') AS kind, count(*) AS n FROM part GROUP BY CUBE (p_type, p_brand, split_part(p_name, ' ', 2))")
def cube_parts(t):
    rows = t.part.select("p_type", "p_brand", F.split("p_name", " ")[1].alias("k"))
    star = lambda c, name: F.coalesce(c, F.lit("*")).alias(name)
    return rows.cube("p_type", "p_brand", "k").agg(F.count("*").alias("n")).select(star("p_type", "type"), star("p_brand", "brand"), star("k", "kind"), "n")


_SETS = "SELECT {0}(l_returnflag, '*') AS flag, {0}(l_linestatus, '*') AS status, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())"


@query("grouping_sets", _SETS.format("coalesce"))
def grouping_sets(t):
    return t.spark.sql(_SETS.format("coalesce").replace("FROM lineitem", "FROM {items}"), items=t.lineitem)


@query("pivot_events", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase FROM events WHERE event_type IN ('click', 'purchase') GROUP BY user_id")
def pivot_events(t):
    return t.events.groupBy("user_id").pivot("event_type", ["click", "purchase"]).agg(F.count(F.lit(1))).na.fill(0).where("click > 0 or purchase > 0")


@query("list_percentiles", "SELECT event_type, quantile_cont(value, 0.5) AS median, round(avg(value), 4) AS mean, round(stddev_samp(value), 4) AS deviation FROM events GROUP BY event_type")
def list_percentiles(t):
    return t.events.groupBy("event_type").agg(F.median("value").alias("median"), F.round(F.avg("value"), 4).alias("mean"), F.round(F.stddev_samp("value"), 4).alias("deviation"))


@query("interval_join", "SELECT c.event_id AS click_id, p.event_id AS purchase_id FROM events c JOIN events p ON c.user_id = p.user_id AND p.ts > c.ts AND p.ts <= c.ts + INTERVAL 6 HOUR WHERE c.event_type = 'click' AND p.event_type = 'purchase'")
def interval_join(t):
    """Range join by time bins: each click meets its own and the next bin of its user."""
    hours = 6
    bin_of = F.floor(F.unix_timestamp("ts") / (3600 * hours))
    clicks = t.events.where("event_type = 'click'").select("user_id", F.col("ts").alias("a"), F.col("event_id").alias("click_id"), F.explode(F.array(bin_of, bin_of + 1)).alias("bin"))
    bought = t.events.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("b"), F.col("event_id").alias("purchase_id"), bin_of.alias("bin"))
    return clicks.join(bought, ["user_id", "bin"]).where((F.col("b") > F.col("a")) & (F.col("b") <= F.col("a") + F.expr(f"interval {hours} hours"))).select("click_id", "purchase_id")


@query("asof_events", "SELECT event_id, coalesce(last_value(CASE WHEN event_type = 'click' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), -1) AS click_before FROM events")
def asof_events(t):
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return t.events.select("event_id", F.coalesce(F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(before), F.lit(-1).cast("long")).alias("click_before"))


@query("windows_tumbling", "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def windows_tumbling(t):
    return E.tumbling(t.events)


@query("windows_sliding", "SELECT s + INTERVAL 6 HOUR * k AS start, event_type, count(*) AS n FROM (SELECT *, time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 18 HOUR AS s FROM events), unnest(range(0, 4)) AS u(k) GROUP BY ALL")
def windows_sliding(t):
    return t.events.groupBy(F.window("ts", "1 day", "6 hours").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


@query(
    "windows_session",
    """WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
    SELECT min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS "end", user_id, count(*) AS n, round(sum(value), 2) AS value FROM s GROUP BY user_id, k""",
)
def windows_session(t):
    return E.sessions(t.events)


@query("moving_average", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW), 4) AS mean4 FROM events")
def moving_average(t):
    return t.events.select("event_id", F.round(F.avg("value").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-3, 0)), 4).alias("mean4"))


@query("hour_before", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS n FROM events")
def hour_before(t):
    return t.events.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(F.col("ts").cast("double")).rangeBetween(-3600, 0)).alias("n"))


@query("json_props", "SELECT event_type, sum(cast(json_extract_string(props, '$.k') AS BIGINT))::BIGINT AS k FROM events GROUP BY event_type")
def json_props(t):
    return t.events.select("event_type", F.from_json("props", "k long")["k"].alias("k")).groupBy("event_type").agg(F.sum("k").alias("k"))


@query("exact_top_k", "SELECT n_regionkey AS region, c_custkey, rank FROM (SELECT n_regionkey, c_custkey, row_number() OVER (PARTITION BY n_regionkey ORDER BY c_acctbal DESC, c_custkey) AS rank FROM customer JOIN nation ON c_nationkey = n_nationkey) WHERE rank <= 5")
def exact_top_k(t):
    rows = t.customer.join(F.broadcast(t.nation), F.col("c_nationkey") == F.col("n_nationkey"))
    ranked = rows.withColumn("rank", F.row_number().over(Window.partitionBy("n_regionkey").orderBy(F.desc("c_acctbal"), "c_custkey")).cast("long"))
    return ranked.where("rank <= 5").select(F.col("n_regionkey").alias("region"), "c_custkey", "rank")


@query("set_operations", "SELECT 'both' AS part, count(*) AS n FROM (SELECT DISTINCT o_custkey FROM orders WHERE o_orderstatus = 'F' INTERSECT SELECT o_custkey FROM orders WHERE o_orderstatus = 'P') UNION ALL SELECT 'only', count(*) FROM (SELECT DISTINCT o_custkey FROM orders WHERE o_orderstatus = 'F' EXCEPT SELECT o_custkey FROM orders WHERE o_orderstatus = 'P')")
def set_operations(t):
    own = lambda s: t.orders.where(F.col("o_orderstatus") == s).select("o_custkey")
    count = lambda df, name: df.agg(F.count("*").alias("n")).select(F.lit(name).alias("part"), "n")
    return count(own("F").intersect(own("P")), "both").unionByName(count(own("F").subtract(own("P")), "only"))


@query("vector_near", f"WITH {O.VECTORS} SELECT src, dst FROM edges WHERE rel = 'near'")
def vector_near(t):
    from ..sources import ontology

    return ontology.vectors(t).edges.where("rel = 'near'").select("src", "dst")


@query("keyword_bits", "SELECT o_custkey, bit_or(CASE o_orderstatus WHEN 'F' THEN 1 WHEN 'O' THEN 2 ELSE 4 END)::BIGINT AS mask FROM orders GROUP BY o_custkey")
def keyword_bits(t):
    bit = F.when(F.col("o_orderstatus") == "F", 1).when(F.col("o_orderstatus") == "O", 2).otherwise(4).cast("long")
    return t.orders.groupBy("o_custkey").agg(F.bit_or(bit).alias("mask"))


@query(
    "price_ranks",
    "SELECT p_partkey, rank() OVER w AS rank, dense_rank() OVER w AS dense, ntile(4) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS quarter, round(percent_rank() OVER w, 6) AS percent, round(cume_dist() OVER w, 6) AS share FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_retailprice)",
)
def price_ranks(t):
    w, total = Window.partitionBy("p_brand").orderBy("p_retailprice"), Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")
    return t.part.select(
        "p_partkey", F.rank().over(w).cast("long").alias("rank"), F.dense_rank().over(w).cast("long").alias("dense"), F.ntile(4).over(total).cast("long").alias("quarter"),
        F.round(F.percent_rank().over(w), 6).alias("percent"), F.round(F.cume_dist().over(w), 6).alias("share"),
    )


@query("third_page", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 20")
def third_page(t):
    return t.orders.select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(20).limit(10)


@query(
    "multiset_operations",
    "SELECT 'except' AS part, count(*) AS n FROM (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' EXCEPT ALL SELECT o_custkey FROM orders WHERE o_orderstatus = 'O') UNION ALL SELECT 'intersect', count(*) FROM (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' INTERSECT ALL SELECT o_custkey FROM orders WHERE o_orderstatus = 'O') UNION ALL SELECT 'union', count(*) FROM (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' UNION SELECT o_custkey FROM orders WHERE o_orderstatus = 'O')",
)
def multiset_operations(t):
    own = lambda s: t.orders.where(F.col("o_orderstatus") == s).select("o_custkey")
    count = lambda df, name: df.agg(F.count("*").alias("n")).select(F.lit(name).alias("part"), "n")
    return count(own("F").exceptAll(own("O")), "except").unionByName(count(own("F").intersectAll(own("O")), "intersect")).unionByName(count(own("F").union(own("O")).distinct(), "union"))


@query(
    "price_histogram",
    """WITH m AS (SELECT min(p_retailprice) AS a, max(p_retailprice) + 0.01 AS b FROM part)
    SELECT least(10, floor((p_retailprice - a) / ((b - a) / 10)))::BIGINT + 1 AS bar, count(*) AS n, round(min(p_retailprice), 2) AS least FROM part, m GROUP BY 1""",
)
def price_histogram(t):
    """Ten bars of equal width over all prices."""
    a, b = t.part.agg(F.min("p_retailprice"), F.max("p_retailprice") + 0.01).first()
    bar = F.width_bucket("p_retailprice", F.lit(a), F.lit(b), F.lit(10)).cast("long")
    return t.part.groupBy(bar.alias("bar")).agg(F.count("*").alias("n"), F.round(F.min("p_retailprice"), 2).alias("least"))


@query("vector_norms", "SELECT vec_id, round(sqrt(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[])), 4) AS norm FROM embeddings")
def vector_norms(t):
    squares = F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x)
    return t.embeddings.select("vec_id", F.round(F.sqrt(squares), 4).alias("norm"))


@query("name_distance", "SELECT DISTINCT p_name, levenshtein(split_part(p_name, ' ', 1), split_part(p_name, ' ', 2)) AS edits, translate(p_name, 'aeiou', '12345') AS coded, lpad(split_part(p_name, ' ', 2), 8, '.') AS padded FROM part")
def name_distance(t):
    trait, kind = F.split("p_name", " ")[0], F.split("p_name", " ")[1]
    return t.part.select("p_name").distinct().select("p_name", F.levenshtein(trait, kind).cast("long").alias("edits"), F.translate("p_name", "aeiou", "12345").alias("coded"), F.lpad(kind, 8, ".").alias("padded"))


@query("order_calendar", "SELECT year(o_orderdate) AS year, strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, count(*) AS n, sum(date_diff('day', o_orderdate::DATE, l_shipdate::DATE))::BIGINT AS days FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL")
def order_calendar(t):
    rows = t.orders.select("o_orderkey", "o_orderdate").join(t.lineitem.select("l_orderkey", "l_shipdate"), F.col("o_orderkey") == F.col("l_orderkey"))
    return rows.groupBy(F.year("o_orderdate").cast("long").alias("year"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(
        F.count("*").alias("n"), F.sum(F.datediff("l_shipdate", "o_orderdate")).alias("days")
    )


@query("xml_fields", "SELECT p_partkey, p_name AS name, p_size::BIGINT AS size FROM part")
def xml_fields(t):
    """Values read back from records written as XML."""
    xml = F.to_xml(F.struct(F.col("p_name").alias("name"), F.col("p_size").alias("size")), {"rowTag": "part"})
    return t.part.select("p_partkey", F.from_xml(xml, "name string, size long").alias("x")).select("p_partkey", "x.name", "x.size")


@query("item_buckets", "SELECT l_returnflag AS flag, count(DISTINCT l_partkey) AS parts, max(l_quantity) AS most, arg_max(l_orderkey, (l_extendedprice, l_orderkey)) AS dearest FROM lineitem GROUP BY l_returnflag")
def item_buckets(t):
    return t.lineitem.groupBy(F.col("l_returnflag").alias("flag")).agg(F.count_distinct("l_partkey").alias("parts"), F.max("l_quantity").alias("most"), F.max_by("l_orderkey", F.struct("l_extendedprice", "l_orderkey")).alias("dearest"))


# operators on nodes, postings and results


def _nodes(t):
    return trees.from_star(t)


def _text_lists(t):
    """Posting lists of some words by text: ``doc_id, dewey, keyword, ns``."""
    return index.postings(_nodes(t), None, {w: [w] for w in _LISTED}, Params(method="text"))


_LISTED = ["urgent", "widget", "building", "gear"]
_LISTS = O.scores("text", _LISTED)


@query("null_safe_refs", f"WITH {O.STAR} SELECT 'order' AS tag, count(*) AS n FROM nodes a JOIN nodes b ON a.doc = b.doc AND len(a.p) = 2 AND len(b.p) = 3 AND a.p = b.p[1:2] AND a.onto IS NOT DISTINCT FROM b.onto")
def null_safe_refs(t):
    """Parents and children with the same reference, two missing ones counting as the same."""
    rows = _nodes(t).select("doc_id", "dewey", "tag", F.col("onto.concept").alias("concept"))
    up = rows.where("tag = 'order'").select(F.col("dewey").alias("up"), "tag", "concept")
    down = rows.where("tag = 'item'").select(F.slice("dewey", 1, 2).alias("parent"), F.col("concept").alias("other"))
    return up.join(down, (F.col("up") == F.col("parent")) & F.col("concept").eqNullSafe(F.col("other"))).groupBy("tag").agg(F.count("*").alias("n"))


@query("records_between", "SELECT o_orderpriority AS priority, count(*) AS n, min(o_orderdate) AS earliest FROM orders WHERE o_orderdate BETWEEN TIMESTAMP '1996-03-01' AND TIMESTAMP '1996-08-31' GROUP BY 1")
def records_between(t):
    """Orders of a range of dates; the range reaches the scan."""
    days = F.col("o_orderdate").between(F.lit("1996-03-01").cast("timestamp"), F.lit("1996-08-31").cast("timestamp"))
    return t.orders.where(days).groupBy(F.col("o_orderpriority").alias("priority")).agg(F.count("*").alias("n"), F.min("o_orderdate").alias("earliest"))


@query("subtree_sizes", f"WITH {O.STAR} SELECT doc AS doc_id, {O.dotted('p[1:2]')} AS node, count(*) AS n FROM nodes WHERE len(p) >= 2 GROUP BY doc, p[1:2]")
def subtree_sizes(t):
    """Containment by pre-order intervals: a node's number and that of the last one below it, joined as ranges inside a document."""
    order = Window.partitionBy("doc_id").orderBy("dewey")
    numbered = _nodes(t).select("doc_id", "dewey", F.row_number().over(order).alias("pre"))
    after = F.lead("pre").over(Window.partitionBy("doc_id").orderBy("pre"))
    total = F.max("pre").over(Window.partitionBy("doc_id"))
    spans = numbered.withColumn("total", total).where(F.size("dewey") == 2).withColumn("last", F.coalesce(after - 1, "total")).select("doc_id", F.col("dewey").alias("top"), "pre", "last")
    below = numbered.select(F.col("doc_id").alias("d"), F.col("pre").alias("own"))
    inside = spans.join(below, (F.col("doc_id") == F.col("d")) & (F.col("pre") <= F.col("own")) & (F.col("own") <= F.col("last")))
    return inside.groupBy("doc_id", D.as_text(F.col("top")).alias("node")).agg(F.count("*").alias("n"))


@query("common_prefixes", _LISTS + """, o AS (SELECT kid, p, lag(p) OVER (PARTITION BY kid, doc ORDER BY p) AS q FROM ns)
    SELECT kid AS keyword, sum(len(list_filter(range(1, 6), lambda i: p[i] = q[i] AND p[1:i] = q[1:i])))::BIGINT AS shared, count(q) AS neighbours FROM o GROUP BY kid""")
def common_prefixes(t):
    """How long a prefix each posting shares with the one before it in its document's list."""
    before = F.lag("dewey").over(Window.partitionBy("keyword", "doc_id").orderBy("dewey"))
    same = F.expr("size(filter(sequence(1, 5), i -> i <= size(dewey) and i <= size(before) and slice(dewey, 1, i) = slice(before, 1, i)))")
    rows = _text_lists(t).withColumn("before", before)
    return rows.groupBy("keyword").agg(F.sum(F.when(F.col("before").isNotNull(), same).otherwise(0)).cast("long").alias("shared"), F.count("before").alias("neighbours"))


@query("running_depth", """WITH e AS (SELECT conv_id, turn, role, text, 1 AS step, 0 AS k FROM conversations UNION ALL SELECT conv_id, turn, role, text, -1, 1 FROM conversations),
    d AS (SELECT conv_id, k, sum(step) OVER (PARTITION BY conv_id ORDER BY turn, role, text, k ROWS UNBOUNDED PRECEDING) AS depth FROM e) SELECT conv_id, max(depth)::BIGINT AS deepest, min(depth)::BIGINT AS least, count(*) AS marks FROM d GROUP BY conv_id""")
def running_depth(t):
    """Depth from the running sum of +1 for each opened and -1 for each closed turn."""
    marks = t.conversations.select("conv_id", "turn", "role", "text", F.explode(F.array(F.struct(F.lit(1).alias("step"), F.lit(0).alias("k")), F.struct(F.lit(-1).alias("step"), F.lit(1).alias("k")))).alias("m"))
    upto = Window.partitionBy("conv_id").orderBy("turn", "role", "text", "m.k").rowsBetween(Window.unboundedPreceding, 0)
    return marks.withColumn("depth", F.sum("m.step").over(upto)).groupBy("conv_id").agg(F.max("depth").alias("deepest"), F.min("depth").alias("least"), F.count("*").alias("marks"))


@query("merge_join_lists", _LISTS + " SELECT a.doc AS doc_id, count(*) AS pairs FROM ns a JOIN ns b ON a.doc = b.doc AND a.kid = 'urgent' AND b.kid = 'widget' GROUP BY a.doc")
def merge_join_lists(t):
    """Two lists joined on their documents by sort and merge."""
    lists = _text_lists(t)
    a, b = (lists.where(F.col("keyword") == w).groupBy("doc_id").agg(F.count("*").alias(w)) for w in ("urgent", "widget"))
    return a.join(b.hint("merge"), "doc_id").select("doc_id", (F.col("urgent") * F.col("widget")).alias("pairs"))


@query("hash_join_gate", _LISTS + ", g AS (SELECT doc FROM ns WHERE kid IN ('gear', 'building') GROUP BY doc HAVING count(DISTINCT kid) = 2) SELECT kid AS keyword, count(*) AS n FROM ns JOIN g USING (doc) GROUP BY kid")
def hash_join_gate(t):
    """Postings of the documents that hold two keywords, joined by a shuffled hash table."""
    lists = _text_lists(t)
    gate = lists.where(F.col("keyword").isin("gear", "building")).groupBy("doc_id").agg(F.count_distinct("keyword").alias("m")).where("m = 2").select("doc_id")
    return lists.join(gate.hint("shuffle_hash"), "doc_id").groupBy("keyword").agg(F.count("*").alias("n"))


@query("list_grouping_sets", _LISTS + ", d AS (SELECT kid, len(p) AS depth FROM ns) SELECT coalesce(kid, '*') AS keyword, coalesce(depth, 0)::INTEGER AS depth, count(*) AS n FROM d GROUP BY GROUPING SETS ((kid, depth), (kid), ())")
def list_grouping_sets(t):
    """Postings by keyword and depth, by keyword, and of all lists."""
    rows = _text_lists(t).select("keyword", F.size("dewey").alias("depth"))
    grouped = t.spark.sql("SELECT coalesce(keyword, '*') AS keyword, coalesce(depth, 0) AS depth, count(*) AS n FROM {rows} GROUP BY GROUPING SETS ((keyword, depth), (keyword), ())", rows=rows)
    return grouped


@query("list_lengths", f"WITH {O.STAR}, w AS (SELECT DISTINCT doc, p, unnest(regexp_extract_all(lower(txt), {O.WORDS})) AS w FROM nodes), n AS (SELECT w, count(*) AS n FROM w GROUP BY w) SELECT count(*) AS keywords, sum(n)::BIGINT AS postings, round(avg(n), 4) AS mean, quantile_cont(n, 0.5) AS median, quantile_disc(n, 0.99)::BIGINT AS p99, max(n) AS most, round(stddev_samp(n), 4) AS deviation FROM n")
def list_lengths(t):
    """Lengths of the text lists of the whole vocabulary: mean, median, 99th percentile, most and deviation."""
    n = index.list_counts(_nodes(t))
    exact = F.expr("percentile_disc(0.99) within group (order by n)").cast("long").alias("p99")
    return n.agg(F.count("*").alias("keywords"), F.sum("n").alias("postings"), F.round(F.avg("n"), 4).alias("mean"), F.median("n").alias("median"), exact, F.max("n").alias("most"), F.round(F.stddev_samp("n"), 4).alias("deviation"))


@query("vocabulary_size", f"WITH {O.STAR} SELECT count(DISTINCT w) > 0 AS near FROM (SELECT unnest(regexp_extract_all(lower(txt), {O.WORDS})) AS w FROM nodes)")
def vocabulary_size(t):
    """Whether the approximate size of the vocabulary lies within a tenth of the exact one."""
    words = _nodes(t).select(F.explode(tokens(F.col("text"))).alias("w"))
    return words.agg((F.abs(F.approx_count_distinct("w", 0.02) / F.count_distinct("w") - 1) < 0.1).alias("near"))


@query("lateral_prefixes", _LISTS + " SELECT kid AS keyword, k::INTEGER AS depth, count(DISTINCT p[1:k]) AS nodes FROM ns, unnest(range(1, len(p) + 1)) AS u(k) GROUP BY kid, k")
def lateral_prefixes(t):
    """Ancestors of each posting by a table function over its row."""
    t.spark.udtf.register("treeseek_ancestors", D.Ancestors)
    return t.spark.sql("SELECT keyword, a.depth, count(DISTINCT a.node) AS nodes FROM {lists}, LATERAL treeseek_ancestors(dewey) AS a GROUP BY keyword, a.depth", lists=_text_lists(t))


@query("sql_surface", _LISTS + f" SELECT tag, kid AS keyword, count(*) AS n, round(max(ns), 6) AS best FROM ns JOIN nodes USING (doc, p) GROUP BY tag, kid")
def sql_surface(t):
    """Plain SQL over the views of an engine: its nodes and posting lists."""
    engine = S.Engine(t.spark, _nodes(t), None, Params(method="text"))
    engine.register("star", {w: [w] for w in _LISTED})
    return t.spark.sql("SELECT n.tag, p.keyword, count(*) AS n, round(max(p.ns), 6) AS best FROM star_postings p JOIN star_nodes n ON p.doc_id = n.doc_id AND p.dewey = n.dewey GROUP BY n.tag, p.keyword")


@query("node_prior", O.covering("text", {"w1a": ["widget", "urgent"]}).replace("AS (SELECT doc, p, kid, irs AS ns FROM nirs)", "AS (SELECT doc, p, kid, irs * CASE WHEN len(p) > 2 THEN 0.5 ELSE 1 END AS ns FROM nirs)") + f"\nSELECT q AS qid, doc AS doc_id, {O.dotted('a')} AS node, round(score, 6) AS score FROM res")
def node_prior(t):
    """Results where nodes below orders weigh half: a prior of nodes multiplies their scores."""
    own, keywords = S.parse({"w1a": ["widget", "urgent"]})
    prior = F.when(F.size("dewey") > 2, 0.5).otherwise(1.0)
    p = Params(method="text")
    found = S.evaluate(index.with_prior(index.postings(_nodes(t), None, keywords, p), prior), own, p)
    return found.select("qid", "doc_id", D.as_text(F.col("node")).alias("node"), F.round("score", 6).alias("score"))


@query("index_statistics", f"WITH {O.STAR}, w AS (SELECT doc, p, regexp_extract_all(lower(txt), {O.WORDS}) AS t FROM nodes) SELECT count(*) AS units, round(avg(len(t)), 6) AS mean_length, (SELECT count(DISTINCT x) FROM (SELECT unnest(t) AS x FROM w)) AS keywords FROM w")
def index_statistics(t):
    """Collection size, mean length and vocabulary as an index's manifest records them."""
    path = scratch(t.spark, "statistics")
    index.write_statistics(_nodes(t), path, Params(method="text"))
    kept = index.manifest(t.spark, path, "statistics")
    return t.spark.createDataFrame([(int(kept["units"]), round(float(kept["mean_length"]), 6), int(kept["keywords"]))], "units long, mean_length double, keywords long")
