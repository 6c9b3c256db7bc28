"""DuckDB SQL for the registered queries, written from the definitions and not from the plans."""

from __future__ import annotations

from ..functions.text import parse_keyword

WORDS = r"'[\p{L}\p{N}]+'"

STAR = """
ord AS (SELECT o_orderkey, o_custkey AS c, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) - 1 AS i, o_orderstatus, o_orderpriority FROM orders),
itm AS (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) - 1 AS j FROM lineitem),
ful AS (SELECT c, i, j, l_partkey, l_suppkey, l_returnflag, l_linestatus, p_name, s_name FROM itm JOIN ord ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey),
nodes AS (
  SELECT c_custkey AS doc, [c_custkey] AS p, 'customer' AS tag, 'customer ' || c_name || ' ' || c_mktsegment AS txt, 9000000000 + c_nationkey AS onto FROM customer
  UNION ALL SELECT c, [c, i], 'order', 'order ' || o_orderstatus || ' ' || o_orderpriority, NULL FROM ord
  UNION ALL SELECT c, [c, i, j], 'item', 'item ' || l_returnflag || ' ' || l_linestatus, NULL FROM ful
  UNION ALL SELECT c, [c, i, j, 0], 'product', 'product ' || p_name, 7000000000 + l_partkey FROM ful
  UNION ALL SELECT c, [c, i, j, 1], 'supplier', 'supplier ' || s_name, 8000000000 + l_suppkey FROM ful)"""

CATALOG = """
fam AS (SELECT p_name AS name, split_part(p_name, ' ', 1) AS trait, split_part(p_name, ' ', 2) AS kind, 4000000000 + row_number() OVER (ORDER BY p_name) AS c FROM (SELECT DISTINCT p_name FROM part)),
knd AS (SELECT kind AS name, 2000000000 + row_number() OVER (ORDER BY kind) AS c FROM (SELECT DISTINCT kind FROM fam)),
trt AS (SELECT trait AS name, 3000000000 + row_number() OVER (ORDER BY trait) AS c FROM (SELECT DISTINCT trait FROM fam)),
typ AS (SELECT ty AS name, 5000000000 + row_number() OVER (ORDER BY ty) AS c FROM (SELECT DISTINCT lower(p_type) AS ty FROM part)),
cls AS (SELECT * FROM (VALUES ('fastener', 11000000001, 'bolt'), ('fastener', 11000000001, 'ring'), ('fastener', 11000000001, 'rod'), ('mechanism', 11000000002, 'gear'), ('mechanism', 11000000002, 'gizmo'),
        ('mechanism', 11000000002, 'widget'), ('slab', 11000000003, 'anvil'), ('slab', 11000000003, 'plate')) AS v(name, c, kind)),
concepts AS (
  SELECT 1000000000 AS c, 'goods' AS name UNION ALL SELECT c, name FROM knd UNION ALL SELECT c, name FROM trt UNION ALL SELECT c, name FROM fam UNION ALL SELECT c, name FROM typ
  UNION ALL SELECT DISTINCT c, name FROM cls UNION ALL SELECT DISTINCT 6000000000 + cast(split_part(p_brand, '#', 2) AS BIGINT), p_brand FROM part
  UNION ALL SELECT 7000000000 + p_partkey, 'sku ' || p_partkey FROM part UNION ALL SELECT 8000000000 + s_suppkey, s_name FROM supplier
  UNION ALL SELECT 9000000000 + n_nationkey, n_name FROM nation UNION ALL SELECT 10000000000 + r_regionkey, r_name FROM region),
bought AS (SELECT l_partkey, l_suppkey, row_number() OVER (PARTITION BY l_partkey ORDER BY sum(l_quantity) DESC, l_suppkey) AS r FROM lineitem GROUP BY l_partkey, l_suppkey),
edges AS (
  SELECT 7000000000 + p_partkey AS src, 'is_a' AS rel, fam.c AS dst FROM part JOIN fam ON p_name = name
  UNION ALL SELECT 7000000000 + p_partkey, 'is_a', typ.c FROM part JOIN typ ON lower(p_type) = name
  UNION ALL SELECT fam.c, 'is_a', knd.c FROM fam JOIN knd ON kind = knd.name UNION ALL SELECT fam.c, 'is_a', trt.c FROM fam JOIN trt ON trait = trt.name
  UNION ALL SELECT knd.c, 'is_a', cls.c FROM cls JOIN knd ON kind = knd.name WHERE cls.kind IN (SELECT name FROM knd) UNION ALL SELECT DISTINCT c, 'is_a', 1000000000 FROM cls
  UNION ALL SELECT 7000000000 + p_partkey, 'made_by', 6000000000 + cast(split_part(p_brand, '#', 2) AS BIGINT) FROM part
  UNION ALL SELECT 7000000000 + l_partkey, 'supplied_by', 8000000000 + l_suppkey FROM bought WHERE r = 1
  UNION ALL SELECT 8000000000 + s_suppkey, 'based_in', 9000000000 + s_nationkey FROM supplier
  UNION ALL SELECT 9000000000 + n_nationkey, 'part_of', 10000000000 + n_regionkey FROM nation),
indeg AS (SELECT rel, dst, count(DISTINCT src) AS n FROM edges GROUP BY rel, dst)"""

#: The materialised view in place of the edges.
DL = """
rels AS (SELECT rel, row_number() OVER (ORDER BY rel) AS r FROM (SELECT DISTINCT rel FROM edges WHERE rel <> 'is_a')),
restr AS (SELECT DISTINCT rels.rel, dst, r * 1000000000000 + dst AS c FROM edges JOIN rels ON edges.rel = rels.rel),
dledges AS (SELECT * FROM edges WHERE rel = 'is_a' UNION ALL SELECT src, 'is_a', restr.c FROM edges JOIN restr ON edges.rel = restr.rel AND edges.dst = restr.dst
  UNION ALL SELECT c, 'dotted', dst FROM restr),
dlconcepts AS (SELECT c, name FROM concepts UNION ALL SELECT restr.c, 'exists ' || rel || ' ' || name FROM restr JOIN concepts ON dst = concepts.c),
dlindeg AS (SELECT dst, count(DISTINCT src) AS n FROM dledges WHERE rel = 'is_a' GROUP BY dst)"""


#: Speakers and languages under what they are, numbered in order of their names.
SPEAKERS = """
concepts AS (SELECT * FROM (VALUES (1, 'assistant'), (2, 'de'), (3, 'en'), (4, 'es'), (5, 'fr'), (6, 'language'), (7, 'participant'), (8, 'system'), (9, 'user')) AS v(c, name)),
edges AS (SELECT a.c AS src, 'is_a' AS rel, b.c AS dst FROM concepts a JOIN concepts b ON (b.name = 'participant' AND a.name IN ('assistant', 'system', 'user')) OR (b.name = 'language' AND a.name IN ('de', 'en', 'es', 'fr'))),
indeg AS (SELECT rel, dst, count(DISTINCT src) AS n FROM edges GROUP BY rel, dst)"""

#: Conversations as trees whose turns cite their speaker.
TALKS = """
nodes AS (SELECT DISTINCT conv_id AS doc, [conv_id] AS p, 'conversation' AS txt, NULL::BIGINT AS onto FROM conversations
  UNION ALL SELECT conv_id, [conv_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) - 1], concat_ws(' ', role, text), CASE role WHEN 'assistant' THEN 1 WHEN 'system' THEN 8 WHEN 'user' THEN 9 END FROM conversations)"""

#: Vectors under their label, each near the three most similar ones of its label.
VECTORS = """
vec AS (SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings),
sims AS (SELECT a.vec_id AS x, b.vec_id AS y, round(list_dot_product(a.e, b.e), 6) AS sim FROM vec a JOIN vec b ON a.label = b.label AND a.vec_id <> b.vec_id),
near AS (SELECT x, y FROM sims QUALIFY row_number() OVER (PARTITION BY x ORDER BY sim DESC, y) <= 3),
concepts AS (SELECT 100 + vec_id AS c, 'vector ' || vec_id AS name FROM embeddings UNION ALL SELECT DISTINCT label::BIGINT, 'label ' || label FROM embeddings),
edges AS (SELECT 100 + vec_id AS src, 'is_a' AS rel, label::BIGINT AS dst FROM embeddings UNION ALL SELECT 100 + x, 'near', 100 + y FROM near),
indeg AS (SELECT rel, dst, count(DISTINCT src) AS n FROM edges GROUP BY rel, dst)"""


def both_graphs() -> str:
    """Catalog and speakers as one collection."""
    rename = lambda s, a: s.replace("concepts", f"{a}_concepts").replace("edges", f"{a}_edges").replace("indeg", f"{a}_indeg")
    return rename(CATALOG, "catalog") + "," + rename(SPEAKERS, "speakers") + """,
concepts AS (SELECT * FROM catalog_concepts UNION ALL SELECT * FROM speakers_concepts), edges AS (SELECT * FROM catalog_edges UNION ALL SELECT * FROM speakers_edges),
indeg AS (SELECT rel, dst, count(DISTINCT src) AS n FROM edges GROUP BY rel, dst)"""


def flow(method: str, delta: float = 0.5, alpha: float = 0.5) -> str:
    """CTE ``e(f, t, w)``."""
    isa = "SELECT dst AS f, src AS t, 1.0::DOUBLE AS w FROM {0} WHERE rel = 'is_a' UNION ALL SELECT src, {0}.dst, 1.0::DOUBLE / n FROM {0} JOIN {1} ON {0}.dst = {1}.dst {2} WHERE {0}.rel = 'is_a'"
    plain = isa.format("edges", "indeg", "AND edges.rel = indeg.rel")
    return {
        "graph": f"e AS (SELECT src AS f, dst AS t, {delta}::DOUBLE AS w FROM edges UNION SELECT dst, src, {delta}::DOUBLE FROM edges)",
        "taxo": f"e AS ({plain})",
        "roles": f"e AS ({plain} UNION ALL SELECT src, edges.dst, {alpha}::DOUBLE / n FROM edges JOIN indeg ON edges.dst = indeg.dst AND edges.rel = indeg.rel WHERE edges.rel <> 'is_a' UNION ALL SELECT dst, src, {alpha}::DOUBLE FROM edges WHERE rel <> 'is_a')",
        "roles_dl": DL + f",\ne AS ({isa.format('dledges', 'dlindeg', '')} UNION ALL SELECT c, dst, {alpha}::DOUBLE FROM restr UNION ALL SELECT dst, c, {alpha}::DOUBLE FROM restr)",
    }[method]


def keyword_table(keywords: list[str]) -> str:
    rows = ", ".join("('{}', [{}])".format(" ".join(w), ", ".join(f"'{x}'" for x in w)) for w in (parse_keyword(k) for k in keywords))
    return f"kws AS (SELECT * FROM (VALUES {rows}) AS v(kid, toks))"


def relevance(name: str, source: str, ids: str, text: str, ir: str = "bm25", norm: str = "max_keyword") -> str:
    """CTEs from ``source`` to ``{name}irs(ids, kid, irs)``."""
    raw = "ln(1 + (n - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * len / a))" if ir == "bm25" else "(1 + ln(tf)) * ln(1 + n / df)"
    irs = {"max_keyword": "s / max(s) OVER (PARTITION BY kid)", "max_global": "s / max(s) OVER ()", "bound": "s / (1 + s)"}[norm]
    return f"""
{name}t AS (SELECT {ids}, regexp_extract_all(lower({text}), {WORDS}) AS t FROM {source}),
{name}tf AS (SELECT * FROM (SELECT {ids}, kid, len(t)::DOUBLE AS len, len(list_filter(range(1, len(t) - len(toks) + 2), lambda i: t[i:i + len(toks) - 1] = toks))::DOUBLE AS tf FROM {name}t, kws WHERE list_contains(t, toks[1])) WHERE tf > 0),
{name}st AS (SELECT count(*)::DOUBLE AS n, avg(len(t)) AS a FROM {name}t),
{name}df AS (SELECT kid, count(*)::DOUBLE AS df FROM {name}tf GROUP BY kid),
{name}raw AS (SELECT {ids}, kid, {raw} AS s FROM {name}tf JOIN {name}df USING (kid), {name}st),
{name}irs AS (SELECT {ids}, kid, {irs} AS irs FROM {name}raw)"""


def concept_map(method: str, theta: float = 0.1, hops: int = 10, **flow_by) -> str:
    """CTEs to ``m(kid, c, s)``; needs CATALOG and kws."""
    names = "dlconcepts" if method == "roles_dl" else "concepts"
    return f"""{flow(method, **flow_by)},{relevance("c", names, "c", "name")},
cs(kid, c, s, h) AS (SELECT kid, c, irs, 0 FROM cirs WHERE irs > {theta} UNION SELECT kid, t, s * w, h + 1 FROM cs JOIN e ON c = f WHERE s * w > {theta} AND h < {3 if method == "graph" else hops}),
m AS (SELECT kid, c, max(s) AS s FROM cs GROUP BY kid, c)"""


#: Combinations of scores between 0 and 1.
COMBINED = {"max": "max(s)", "sum": "least(sum(s), 1.0)", "sum_clip": "least(sum(s), 1.0)", "noisy_or": "1 - exp(sum(ln(1 - least(s, 1 - 1e-12))))"}


def origins(method: str, agg: str, theta: float = 0.1, hops: int = 10) -> str:
    """CTEs to ``m(kid, c, s)`` where scores are kept for each seed and then combined; needs CATALOG and kws."""
    return f"""{flow(method)},{relevance("c", "concepts", "c", "name")},
cs(kid, seed, c, s, h) AS (SELECT kid, c, c, irs, 0 FROM cirs WHERE irs > {theta} UNION SELECT kid, seed, t, s * w, h + 1 FROM cs JOIN e ON c = f WHERE s * w > {theta} AND h < {hops}),
m AS (SELECT kid, c, {COMBINED[agg]} AS s FROM (SELECT kid, seed, c, max(s) AS s FROM cs GROUP BY kid, seed, c) GROUP BY kid, c)"""


def scores(method: str, keywords: list[str], trees: str = STAR, ns_agg: str = "max", graph: str = CATALOG, **how) -> str:
    """CTEs to ``ns(doc, p, kid, ns)``."""
    head = f"WITH RECURSIVE {trees},\n{keyword_table(keywords)},{relevance('n', 'nodes', 'doc, p', 'txt')}"
    if method == "text":
        return head + ",\nns AS (SELECT doc, p, kid, irs AS ns FROM nirs)"
    return head + f",{graph},\n{concept_map(method, **how)},\nns AS (SELECT doc, p, kid, {COMBINED[ns_agg]} AS ns FROM (SELECT doc, p, kid, irs AS s FROM nirs UNION ALL SELECT doc, p, kid, s FROM nodes JOIN m ON onto = c) GROUP BY doc, p, kid)"


def covering(method: str, queries: dict[str, list[str]], delta: float = 0.5, node_agg: str = "max", query_agg: str = "sum", **how) -> str:
    """CTEs to ``r0(q, doc, a, score)`` and ``res`` (the smallest ones)."""
    pairs = [(q, " ".join(parse_keyword(k)), len(ks)) for q, ks in queries.items() for k in ks]
    table = ", ".join(f"('{q}', '{k}', {m})" for q, k, m in pairs)
    return (
        scores(method, list(dict.fromkeys(k for ks in queries.values() for k in ks)), **how)
        + f""",
qk AS (SELECT * FROM (VALUES {table}) AS v(q, kid, m)),
pre AS (SELECT q, m, kid, doc, p[1:k] AS a, {node_agg}(ns * pow({delta}, len(p) - k)) AS s FROM ns JOIN qk USING (kid), unnest(range(1, len(p) + 1)) AS u(k) GROUP BY ALL),
r0 AS (SELECT q, doc, a, {query_agg}(s) AS score FROM pre GROUP BY q, m, doc, a HAVING count(*) = m),
res AS (SELECT * FROM r0 x WHERE NOT EXISTS (SELECT 1 FROM r0 y WHERE y.q = x.q AND y.doc = x.doc AND len(y.a) > len(x.a) AND y.a[1:len(x.a)] = x.a))"""
    )


def dotted(path: str) -> str:
    return f"array_to_string({path}, '.')"


def ranked(source: str = "res", k: int = 10) -> str:
    return f"(SELECT q, doc, a, round(score, 6) AS score, row_number() OVER (PARTITION BY q ORDER BY round(score, 6) DESC, doc, a) AS r FROM {source} QUALIFY r <= {k})"


def top(method: str, queries: dict[str, list[str]], k: int = 10, **how) -> str:
    return covering(method, queries, **how) + f"\nSELECT q AS qid, '{method}' AS method, r AS rank, doc AS doc_id, {dotted('a')} AS node, score FROM {ranked(k=k)}"


def kendall(lists: str, names: list[str], penalty: float = 0.5, norm: str = "theoretical") -> str:
    """Mean top-k distance of each pair of names; ``lists`` gives ``method, qid, node, rank``. An absent item ranks behind all."""
    mean = "round(avg(CASE WHEN most > 0 THEN raw / most ELSE 0 END), 6)" if norm == "theoretical" else "round(round(avg(raw), 6) / max(round(avg(raw), 6)) OVER (), 6)"
    order = ", ".join(f"('{n}', {i})" for i, n in enumerate(names))
    return f"""WITH r AS ({lists}), o AS (SELECT * FROM (VALUES {order}) AS v(name, i)), mm AS (SELECT x.name AS ma, y.name AS mb FROM o x JOIN o y ON x.i < y.i),
u AS (SELECT DISTINCT ma, mb, qid, node FROM mm JOIN r ON method = ma OR method = mb),
v AS (SELECT u.*, coalesce(x.rank, 1000000) AS ra, coalesce(y.rank, 1000000) AS rb FROM u LEFT JOIN r x ON x.method = ma AND x.qid = u.qid AND x.node = u.node LEFT JOIN r y ON y.method = mb AND y.qid = u.qid AND y.node = u.node),
w AS (SELECT p.ma, p.mb, p.qid, sum(CASE WHEN (p.ra = 1000000 AND q.ra = 1000000) OR (p.rb = 1000000 AND q.rb = 1000000) THEN {penalty} WHEN (p.ra < q.ra) <> (p.rb < q.rb) THEN 1 ELSE 0 END) AS raw
  FROM v p JOIN v q ON p.ma = q.ma AND p.mb = q.mb AND p.qid = q.qid AND p.node < q.node GROUP BY ALL),
z AS (SELECT ma, mb, qid, count(*) FILTER (ra < 1000000)::DOUBLE AS na, count(*) FILTER (rb < 1000000)::DOUBLE AS nb FROM v GROUP BY ALL),
l AS (SELECT z.*, coalesce(raw, 0) AS raw, na * nb + {penalty} * (na * (na - 1) / 2 + nb * (nb - 1) / 2) AS most FROM z LEFT JOIN w ON z.ma = w.ma AND z.mb = w.mb AND z.qid = w.qid)
SELECT ma AS method_a, mb AS method_b, {mean} AS distance, count(*) AS queries FROM l GROUP BY ma, mb"""
