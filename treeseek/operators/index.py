"""Node scores and the keyword index."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import ir
from ..functions.text import phrase_tf
from ..params import Params
from ..sources.ontology import ConceptGraph
from ..sources.trees import with_tokens
from . import reach
from .association import concept_map, seeds

IDS = ["doc_id", "dewey"]
#: Tasks that make postings, for each shuffle partition.
SPREAD = 4

#: Columns of the stored parts; declared, so that an index without rows can be read.
STORED = {
    "postings": "doc_id long, dewey array<long>, keyword string, ns double",
    "text": "doc_id long, dewey array<long>, keyword string, irs double",
    "concepts": "keyword string, system string, concept long, cs double",
    "references": "doc_id long, dewey array<long>, system string, concept long",
}


def text_scores(nodes: DataFrame, keywords: dict[str, list[str]] | None, p: Params) -> DataFrame:
    """``doc_id, dewey, keyword, irs``; every node is a unit."""
    units = with_tokens(nodes, p.stem).select(*IDS, "tokens")
    return ir.scores(units, IDS, keywords, p)


def node_scores(nodes: DataFrame, irs: DataFrame, cscore: DataFrame | None, p: Params) -> DataFrame:
    """``doc_id, dewey, keyword, ns``: of text score and concept score the larger (or another monotone combination).

    Both come as rows and meet in one aggregate, so no outer join is needed;
    nodes without a reference have no concept row.
    """
    rows = irs.select(*IDS, "keyword", F.col("irs").alias("ns"))
    if cscore is not None:
        rows = rows.unionByName(references(nodes).join(cscore, ["system", "concept"]).select(*IDS, "keyword", F.col("cs").alias("ns")))
    return rows


def combined(rows: DataFrame, ns_agg: str = "max") -> DataFrame:
    agg = {"max": F.max("ns"), "sum_clip": F.least(F.sum("ns"), F.lit(1.0)), "noisy_or": 1 - F.exp(F.sum(F.log1p(-F.least("ns", F.lit(1 - 1e-12)))))}[ns_agg]
    return rows.groupBy(*IDS, "keyword").agg(agg.alias("ns"))


def gathered(nodes: DataFrame, irs: DataFrame) -> DataFrame:
    """``doc_id, dewey, own, cites``: of each node the larger text score of each keyword (``keyword, ns``) and the distinct concepts it cites; the same for all methods."""
    cite = F.struct("system", "concept")
    rows = irs.select(*IDS, F.struct("keyword", F.col("irs").alias("ns")).alias("x"), F.lit(None).cast("struct<system:string,concept:long>").alias("cite"))
    rows = rows.unionByName(references(nodes).select(*IDS, F.lit(None).cast("struct<keyword:string,ns:double>").alias("x"), cite.alias("cite")))
    met = rows.groupBy(*IDS).agg(F.sort_array(F.collect_list("x")).alias("x"), F.collect_set("cite").alias("cites"))
    # of a keyword's scores the last is the largest
    best = F.filter("x", lambda e, i: (i == F.size("x") - 1) | (F.get("x", i + 1)["keyword"] != e["keyword"]))
    return met.select(*IDS, best.alias("own"), "cites")


def made(met: DataFrame, cscore: DataFrame | None) -> DataFrame:
    """The rows of ``combined(node_scores(..))`` under ``max`` from ``gathered`` nodes: each posting is made once, where its node meets the map, and never moves.

    A node that cites one concept takes the concept's scores as they are, but
    for the words it holds itself. Nodes that cite several, as rows of repeated
    keys do, take the largest.
    """
    text = met.select(*IDS, "cites", F.inline("own"))
    if cscore is None:
        return text.drop("cites")
    cited = lambda of: of.select("*", F.get("cites", 0)["system"].alias("system"), F.get("cites", 0)["concept"].alias("concept")).drop("cites")
    own = cited(text.where("size(cites) = 1")).join(cscore, ["system", "concept", "keyword"], "left").select(*IDS, "keyword", F.greatest("ns", "cs").alias("ns"))
    words = F.transform("own", lambda x: x["keyword"])
    # few rows meet in many: a number of partitions that is given isn't lowered by the size of what is read
    n = SPREAD * int(met.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    lent = cited(met.where("size(cites) = 1").select(*IDS, words.alias("words"), "cites")).repartition(n, "system", "concept")
    lent = lent.join(cscore.repartition(n, "system", "concept").hint("merge"), ["system", "concept"])
    lent = lent.where(~F.array_contains("words", F.col("keyword"))).select(*IDS, "keyword", F.col("cs").alias("ns"))
    several = met.where("size(cites) > 1")
    both = several.select(*IDS, F.inline("cites")).join(cscore, ["system", "concept"]).select(*IDS, "keyword", F.col("cs").alias("ns"))
    rest = combined(several.select(*IDS, F.inline("own")).unionByName(both))
    return text.where("size(cites) = 0").drop("cites").unionByName(own).unionByName(lent).unionByName(rest)


def postings(nodes: DataFrame, graph: ConceptGraph | None, keywords: dict[str, list[str]] | None, p: Params, met: DataFrame | None = None) -> DataFrame:
    """``doc_id, dewey, keyword, ns`` of a method, for given keywords or all words. ``met``: the ``gathered`` nodes, where they are stored."""
    cscore = None if p.method == "text" or graph is None else concept_map(graph, keywords, p)
    if met is not None and p.ns_agg == "max":
        return made(met, cscore)
    return combined(node_scores(nodes, text_scores(nodes, keywords, p), cscore, p), p.ns_agg)


def node_lists(nodes: DataFrame, graph: ConceptGraph | None, keywords: dict[str, list[str]], p: Params, irs: DataFrame | None = None) -> DataFrame:
    """``doc_id, dewey, list``: what ``postings`` holds, with a node's concept scores in one row; ``list`` has ``k``, the keyword's place in ``keywords``, and ``s``.

    A node may have several rows, of text and of concepts; the larger score of a keyword counts. ``irs``: the nodes' ``text_scores``, where they are stored.
    """
    place = F.create_map(*[F.lit(x) for i, k in enumerate(keywords) for x in (k, i)])
    entry = lambda s: F.struct(place[F.col("keyword")].alias("k"), F.col(s).alias("s"))
    rows = (text_scores(nodes, keywords, p) if irs is None else irs).select(*IDS, F.array(entry("irs")).alias("list"))
    if p.method != "text" and graph is not None:
        reached = concept_map(graph, keywords, p).groupBy("system", "concept").agg(F.collect_list(entry("cs")).alias("list"))
        rows = rows.unionByName(references(nodes).join(reached, ["system", "concept"]).select(*IDS, "list"))
    return rows


def near_concepts(nodes: DataFrame, graph: ConceptGraph, hops: int) -> DataFrame:
    """``system, concept`` within ``hops`` relationships of a cited concept."""
    near = references(nodes).select("system", "concept").distinct()
    both = graph.edges.select("system", F.col("src").alias("concept"), F.col("dst").alias("to")).unionByName(graph.edges.select("system", F.col("dst").alias("concept"), F.col("src").alias("to"))).distinct()
    for _ in range(hops):
        near = near.unionByName(near.join(both, ["system", "concept"]).select("system", F.col("to").alias("concept"))).distinct()
    return near


def vocabulary(nodes: DataFrame, graph: ConceptGraph, hops: int | None = None) -> DataFrame:
    """``keyword``: words of nodes and terms; with ``hops``, of the terms of concepts that near to a cited one."""
    words = with_tokens(nodes).select(F.explode("tokens").alias("keyword"))
    units = graph.units()
    if hops is not None:
        units = units.join(near_concepts(nodes, graph, hops), ["system", "concept"], "left_semi")
    return words.union(units.select(F.explode("tokens").alias("keyword"))).distinct()


def _bucketed(rows: DataFrame, spread: str, path: str, buckets: int, salt: int, *order: str) -> None:
    """A folder for each keyword bucket; a keyword's rows are dealt over ``salt`` files by ``spread``, so a hot keyword is no hot task."""
    placed = rows.withColumn("kw_bucket", F.pmod(F.xxhash64("keyword"), F.lit(buckets)).cast("int"))
    placed.repartition("kw_bucket", F.pmod(F.xxhash64(spread), F.lit(salt))).sortWithinPartitions("kw_bucket", "keyword", *order).write.partitionBy("kw_bucket").mode("overwrite").parquet(path)


def write(index: DataFrame, path: str, p: Params, buckets: int = 32, salt: int = 8) -> None:
    """Posting lists as Parquet, rows in Dewey order."""
    _bucketed(index, "doc_id", f"{path}/postings", buckets, salt, *IDS)
    _describe(index.sparkSession, path, p, buckets)


def write_made(nodes: DataFrame, irs: DataFrame, cscore: DataFrame | None, keywords: dict[str, list[str]] | None, path: str, p: Params, buckets: int = 32, met: DataFrame | None = None) -> None:
    """What ``write`` stores of ``combined(node_scores(..))`` for given keywords or all words, without a move of the postings.

    Postings are ``made`` where they are written, so a keyword's rows lie in as
    many files as there are partitions. ``met``: the ``gathered`` nodes, where they are stored.
    """
    if p.ns_agg != "max":
        return write(combined(node_scores(nodes, irs, cscore, p), p.ns_agg), path, p, buckets)
    placed = made(gathered(nodes, irs) if met is None else met, cscore).withColumn("kw_bucket", F.pmod(F.xxhash64("keyword"), F.lit(buckets)).cast("int"))
    placed.sortWithinPartitions("kw_bucket", "keyword", *IDS).write.partitionBy("kw_bucket").mode("overwrite").parquet(f"{path}/postings")
    _describe(nodes.sparkSession, path, p, buckets)


def _describe(spark: SparkSession, path: str, p: Params, buckets: int) -> None:
    spark.createDataFrame([{**{k: str(v) for k, v in p.record().items()}, "buckets": str(buckets)}]).write.mode("overwrite").json(f"{path}/manifest")


def scan(spark: SparkSession, path: str, keywords: list[str], buckets: int = 32, part: str = "postings") -> DataFrame:
    """The lists of some keywords: bucket folders and row groups of others are never read."""
    frame = spark.createDataFrame([(k,) for k in keywords], "keyword string").select(F.pmod(F.xxhash64("keyword"), F.lit(buckets)).cast("int").alias("b"))
    wanted = sorted({r["b"] for r in frame.collect()})
    return spark.read.schema(f"{STORED[part]}, kw_bucket int").parquet(f"{path}/{part}").where(F.col("kw_bucket").isin(wanted) & F.col("keyword").isin(keywords)).drop("kw_bucket")


def references(nodes: DataFrame) -> DataFrame:
    """``doc_id, dewey, system, concept`` of the nodes that cite a concept."""
    return nodes.where("onto is not null").select(*IDS, F.col("onto.system").alias("system"), F.col("onto.concept").alias("concept"))


def write_factored(nodes: DataFrame, graph: ConceptGraph | None, keywords: dict[str, list[str]] | None, path: str, p: Params, buckets: int = 32, salt: int = 8) -> None:
    """Text lists, concept map and references side by side, for ``scan_factored``.

    A concept's score is stored once and not once for each node that cites it,
    which is what makes posting lists with concepts many times longer than text lists.
    """
    _bucketed(text_scores(nodes, keywords, p), "doc_id", f"{path}/text", buckets, salt, *IDS)
    if p.method != "text" and graph is not None:
        _bucketed(concept_map(graph, keywords, p), "concept", f"{path}/concepts", buckets, salt, "system", "concept")
        references(nodes).repartition("system", "concept").sortWithinPartitions("system", "concept", *IDS).write.mode("overwrite").parquet(f"{path}/references")
    _describe(nodes.sparkSession, path, p.but(layout="factored"), buckets)


def scan_factored(spark: SparkSession, path: str, keywords: list[str], p: Params, buckets: int = 32) -> DataFrame:
    """The same rows as ``postings``, joined when a query asks for them."""
    rows = scan(spark, path, keywords, buckets, "text").withColumnRenamed("irs", "ns")
    if p.method != "text":
        cited = spark.read.schema(STORED["references"]).parquet(f"{path}/references").join(scan(spark, path, keywords, buckets, "concepts"), ["system", "concept"])
        rows = rows.unionByName(cited.select(*IDS, "keyword", F.col("cs").alias("ns")))
    return combined(rows, p.ns_agg)


def manifest(spark: SparkSession, path: str, part: str = "manifest") -> dict:
    return spark.read.json(f"{path}/{part}").first().asDict()


def write_statistics(nodes: DataFrame, path: str, p: Params) -> None:
    """Statistics of a version of an index: ``df`` of each keyword as Parquet; units, mean length and keywords beside the manifest.

    Scores of later batches may use them until a compaction writes them anew.
    """
    units = with_tokens(nodes, p.stem).select(*IDS, "tokens")
    counts, n, average = ir.counted(units, IDS, None)
    df = counts.groupBy("keyword").agg(F.count("*").alias("df"))
    df.write.mode("overwrite").parquet(f"{path}/df")
    keywords = nodes.sparkSession.read.schema("keyword string, df long").parquet(f"{path}/df").count()
    spark = nodes.sparkSession
    spark.createDataFrame([(n, average, keywords)], "units long, mean_length double, keywords long").write.mode("overwrite").json(f"{path}/statistics")


def with_prior(lists: DataFrame, prior: Column) -> DataFrame:
    """Posting lists whose scores are multiplied by a node's prior (a column of ``doc_id`` and ``dewey``), at most 1."""
    return lists.withColumn("ns", F.least(F.col("ns") * prior, F.lit(1.0)))


def list_counts(nodes: DataFrame) -> DataFrame:
    """``keyword, n``: the length of the text list of every word."""
    words = with_tokens(nodes).select(F.explode(F.array_distinct("tokens")).alias("keyword"))
    return words.groupBy("keyword").agg(F.count("*").alias("n"))


def postings_stats(index: DataFrame) -> DataFrame:
    """Lists, rows, and mean, median and largest rows of a list."""
    per = index.groupBy("keyword").agg(F.count("*").alias("n"))
    return per.agg(F.count("*").alias("keywords"), F.sum("n").alias("postings"), F.avg("n").alias("per_keyword"), F.max("n").alias("largest"))


def word_groups(nodes: DataFrame, p: Params, keywords: dict[str, list[str]] | None = None) -> DataFrame:
    """``keyword, system, concept, own``: how many nodes that cite a concept (null: none) hold a word, or a given keyword."""
    words = F.array_distinct("tokens")
    if keywords is not None:
        words = F.filter(F.array(*[F.when(phrase_tf(F.col("tokens"), w) > 0, F.lit(k)) for k, w in keywords.items()]), lambda k: k.isNotNull())
    with_word = with_tokens(nodes, p.stem).select(F.col("onto"), F.explode(words).alias("keyword"))
    return with_word.groupBy("keyword", "onto.system", "onto.concept").agg(F.count("*").alias("own"))


def citations(nodes: DataFrame) -> DataFrame:
    """``system, concept, all``: how many nodes cite a concept."""
    return references(nodes).groupBy("system", "concept").agg(F.count("*").alias("all"))


def list_lengths(nodes: DataFrame, graph: ConceptGraph | None, p: Params, keywords: dict[str, list[str]] | None = None, by_word: DataFrame | None = None, cited: DataFrame | None = None) -> DataFrame:
    """``keyword, n``: the length of the posting list of every word, or of each given keyword, under a method, without making the lists.

    A list holds the nodes with the word and those that cite a concept of its
    map; nodes of both kinds are counted once. Each node has one row.
    ``word_groups`` and ``citations`` may come stored.
    """
    by_word = word_groups(nodes, p, keywords) if by_word is None else by_word
    if p.method == "text" or graph is None:
        return by_word.groupBy("keyword").agg(F.sum("own").alias("n"))
    cited = citations(nodes) if cited is None else cited
    if keywords is None and p.method == "graph" and p.strategy == "merged" and p.delta_onto < 1:
        return reach.lengths(seeds(graph, None, p), graph.edges, cited, by_word, p)
    reached = concept_map(graph, keywords, p).join(cited, ["system", "concept"]).select("keyword", "system", "concept", "all")
    # a group of citing nodes counts whole where its concept is reached, else with the nodes that hold the word
    rows = by_word.select("keyword", "system", "concept", "own", F.lit(0).cast("long").alias("all")).unionByName(reached.withColumn("own", F.lit(0).cast("long")))
    groups = rows.groupBy("keyword", "system", "concept").agg(F.sum("own").alias("own"), F.max("all").alias("all"))
    return groups.groupBy("keyword").agg(F.sum(F.greatest("own", "all")).alias("n"))
