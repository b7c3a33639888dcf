"""DuckDB forms of the primitives, shared by the oracle of every workload."""

from __future__ import annotations

from ..functions.stem import stem_sql

_HOST = "regexp_extract(url, '^https?://([^/?#]+)', 1)"

PREFIX = f"""
WITH RECURSIVE web_parts AS (SELECT page_id, url, {_HOST} AS host, regexp_extract(url, '^https?://[^/?#]+/([^/?#]+)/', 1) AS section FROM pages),
web AS (SELECT *, regexp_extract(host, '([^.]+)$', 1) AS tld, regexp_extract(host, '([^.]+\\.[^.]+)$', 1) AS dom FROM web_parts),
parts AS (SELECT *, regexp_extract(p_name, '([^ ]+)$', 1) AS noun FROM part),
evs AS (SELECT *, json_extract_string(props, '$.k') AS k FROM events),
concepts(ontology, concept, label, documentation, kind) AS (
  SELECT o, o || ':thing', 'thing', NULL, 'root' FROM (VALUES ('geo'), ('catalog'), ('web'), ('corpus'), ('behaviour')) v(o)
  UNION ALL SELECT 'geo', 'region:' || r_regionkey, r_name, NULL, 'region' FROM region
  UNION ALL SELECT 'geo', 'nation:' || n_nationkey, n_name, NULL, 'nation' FROM nation
  UNION ALL SELECT 'geo', 'customer:' || c_custkey, c_name, NULL, 'customer' FROM customer
  UNION ALL SELECT 'geo', 'supplier:' || s_suppkey, s_name, NULL, 'supplier' FROM supplier
  UNION ALL SELECT DISTINCT 'catalog', 'type:' || p_type, p_type, NULL, 'type' FROM parts
  UNION ALL SELECT DISTINCT 'catalog', 'brand:' || p_brand, p_brand, NULL, 'brand' FROM parts
  UNION ALL SELECT DISTINCT 'catalog', 'noun:' || noun, noun, NULL, 'noun' FROM parts
  UNION ALL SELECT DISTINCT 'catalog', 'name:' || p_name, p_name, NULL, 'name' FROM parts
  UNION ALL SELECT 'catalog', 'part:' || p_partkey, p_name, concat_ws(' ', p_name, p_type, p_brand), 'part' FROM parts
  UNION ALL SELECT DISTINCT 'web', 'tld:' || tld, tld, NULL, 'tld' FROM web
  UNION ALL SELECT DISTINCT 'web', 'dom:' || dom, dom, NULL, 'dom' FROM web
  UNION ALL SELECT DISTINCT 'web', 'host:' || host, host, NULL, 'host' FROM web
  UNION ALL SELECT DISTINCT 'web', 'section:' || host || '/' || section, section, NULL, 'section' FROM web
  UNION ALL SELECT 'web', 'page:' || page_id, url, NULL, 'page' FROM web
  UNION ALL SELECT DISTINCT 'corpus', 'lang:' || lang, lang, NULL, 'lang' FROM documents
  UNION ALL SELECT DISTINCT 'corpus', 'feed:' || lang || '/' || source, lang || '/' || source, NULL, 'feed' FROM documents
  UNION ALL SELECT 'corpus', 'doc:' || doc_id, 'document ' || doc_id, NULL, 'doc' FROM documents
  UNION ALL SELECT DISTINCT 'behaviour', 'kind:' || event_type, event_type, NULL, 'kind' FROM evs
  UNION ALL SELECT DISTINCT 'behaviour', 'key:' || event_type || '/' || k, event_type || ' ' || k, NULL, 'key' FROM evs),
isa(ontology, child, parent) AS (
  SELECT 'geo', 'region:' || r_regionkey, 'geo:thing' FROM region
  UNION SELECT 'geo', 'nation:' || n_nationkey, 'region:' || n_regionkey FROM nation
  UNION SELECT 'geo', 'customer:' || c_custkey, 'nation:' || c_nationkey FROM customer
  UNION SELECT 'geo', 'supplier:' || s_suppkey, 'nation:' || s_nationkey FROM supplier
  UNION SELECT 'catalog', 'part:' || p_partkey, 'type:' || p_type FROM parts
  UNION SELECT 'catalog', 'part:' || p_partkey, 'brand:' || p_brand FROM parts
  UNION SELECT 'catalog', 'part:' || p_partkey, 'name:' || p_name FROM parts
  UNION SELECT 'catalog', 'name:' || p_name, 'noun:' || noun FROM parts
  UNION SELECT 'catalog', 'type:' || p_type, 'catalog:thing' FROM parts
  UNION SELECT 'catalog', 'brand:' || p_brand, 'catalog:thing' FROM parts
  UNION SELECT 'catalog', 'noun:' || noun, 'catalog:thing' FROM parts
  UNION SELECT 'web', 'tld:' || tld, 'web:thing' FROM web
  UNION SELECT 'web', 'dom:' || dom, 'tld:' || tld FROM web
  UNION SELECT 'web', 'host:' || host, 'dom:' || dom FROM web
  UNION SELECT 'web', 'section:' || host || '/' || section, 'host:' || host FROM web
  UNION SELECT 'web', 'page:' || page_id, 'section:' || host || '/' || section FROM web
  UNION SELECT 'corpus', 'lang:' || lang, 'corpus:thing' FROM documents
  UNION SELECT 'corpus', 'feed:' || lang || '/' || source, 'lang:' || lang FROM documents
  UNION SELECT 'corpus', 'doc:' || doc_id, 'feed:' || lang || '/' || source FROM documents
  UNION SELECT 'behaviour', 'kind:' || event_type, 'behaviour:thing' FROM evs
  UNION SELECT 'behaviour', 'key:' || event_type || '/' || k, 'kind:' || event_type FROM evs),
reach(ontology, concept, ancestor, dist) AS (
  SELECT ontology, concept, concept, 0 FROM concepts
  UNION SELECT r.ontology, r.concept, i.parent, r.dist + 1 FROM reach r JOIN isa i ON i.ontology = r.ontology AND i.child = r.ancestor),
closure AS (SELECT ontology, concept, ancestor, min(dist) AS dist FROM reach GROUP BY ALL),
depth AS (SELECT ontology, concept, dist + 1 AS depth FROM closure WHERE ancestor = ontology || ':thing'),
total AS (SELECT count(*) + 1 AS n FROM concepts),
sub AS (SELECT ontology, ancestor AS concept, count(*) AS n FROM closure GROUP BY ALL),
ic AS (SELECT ontology, concept, sub.n, sub.n::double / total.n AS p, abs(log2(sub.n::double / total.n)) AS ic FROM sub, total)
"""

LONGEST = "(SELECT max(dist) + 1 FROM reach)"


def scores(pairs: str, ic: str = "ic", proper: bool = False, rule: str = "min_path") -> str:
    """CTEs ``pr`` (x, y), ``scored``: x, ox, y, oy, n1, n2, anc, depth, conceptual, inverse_path, edge, resnik, lin."""
    order = {"min_path": "n1 + n2, depth DESC, anc", "max_ic": "ic DESC, n1 + n2, anc", "deepest": "depth DESC, n1 + n2, anc"}[rule]
    strict = " AND a.dist > 0 AND b.dist > 0" if proper else ""
    return f""",
pr AS ({pairs}),
common AS (SELECT x, y, a.ancestor AS anc, a.dist AS n1, b.dist AS n2, d.depth, i.ic FROM pr JOIN closure a ON a.concept = x JOIN closure b ON b.concept = y AND b.ancestor = a.ancestor
           JOIN depth d ON d.concept = a.ancestor JOIN {ic} i ON i.concept = a.ancestor WHERE a.ontology = b.ontology{strict}),
best AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY x, y ORDER BY {order}) AS rn FROM common) WHERE rn = 1),
top AS (SELECT x, y, max(ic) AS resnik FROM common GROUP BY x, y),
met AS (SELECT pr.x, dx.ontology AS ox, pr.y, dy.ontology AS oy, coalesce(best.n1, dx.depth) AS n1, coalesce(best.n2, dy.depth) AS n2, coalesce(best.anc, '*root*') AS anc, coalesce(best.depth, 0) AS depth,
        coalesce(best.ic, 0) AS mic, coalesce(top.resnik, 0) AS resnik, ix.ic AS icx, iy.ic AS icy
        FROM pr JOIN depth dx ON dx.concept = pr.x JOIN depth dy ON dy.concept = pr.y JOIN {ic} ix ON ix.concept = pr.x JOIN {ic} iy ON iy.concept = pr.y
        LEFT JOIN best ON best.x = pr.x AND best.y = pr.y LEFT JOIN top ON top.x = pr.x AND top.y = pr.y),
scored AS (SELECT *, 2.0 * (depth + 1) / (n1 + n2 + 2.0 * (depth + 1)) AS conceptual, 1.0 / (1 + n1 + n2) AS inverse_path,
           (2 * {LONGEST} - n1 - n2)::double / (2 * {LONGEST}) AS edge, CASE WHEN icx + icy > 0 THEN 2 * mic / (icx + icy) WHEN x = y THEN 1 ELSE 0 END AS lin FROM met)
"""


ROOT_PATHS = """,
chosen AS (SELECT ontology, child, parent FROM (SELECT i.*, row_number() OVER (PARTITION BY i.ontology, i.child ORDER BY d.depth, i.parent) AS rn FROM isa i JOIN depth d ON d.concept = i.parent AND d.ontology = i.ontology) WHERE rn = 1),
paths(concept, path) AS (SELECT ontology || ':thing', [ontology || ':thing'] FROM (SELECT DISTINCT ontology FROM concepts) UNION ALL SELECT c.child, list_append(p.path, c.child) FROM paths p JOIN chosen c ON c.parent = p.concept)
"""


def seq_text(x: str, axis: str) -> str:
    return f"array_to_string(list_transform({x}, lambda s: chr((64 + list_position({axis}, s))::int)), '')"


TOKENS = "list_filter(regexp_split_to_array(lower(text), '[^\\p{L}\\p{N}]+'), lambda w: length(w) > 0)"


def terms(source: str, key: str) -> str:
    """CTEs ``tf``(key, term, tf), ``weights``(key, term, tf, df, weight), ``norm``(key, xx) of a relation (key, text)."""
    return f""",
src AS ({source}),
words AS (SELECT {key}, w AS word, count(*) AS tf FROM (SELECT {key}, unnest({TOKENS}) AS w FROM src) GROUP BY ALL),
vocab AS ({stem_sql("(SELECT DISTINCT word FROM words)", "word", "term")}),
tf AS (SELECT {key}, term, sum(tf)::bigint AS tf FROM words JOIN vocab USING (word) GROUP BY ALL),
dfs AS (SELECT term, count(*) AS df FROM tf GROUP BY term),
weights AS (SELECT {key}, term, tf, df, tf * ln((SELECT count(*) FROM src)::double / df) AS weight FROM tf JOIN dfs USING (term)),
norm AS (SELECT {key}, sum(weight * weight) AS xx FROM weights GROUP BY {key})
"""


DOC_TERMS = terms("SELECT doc_id, text FROM documents", "doc_id")
CONCEPT_TEXT = "SELECT c.concept, concat_ws(' ', label, documentation, d.text) AS text FROM concepts c LEFT JOIN (SELECT 'doc:' || doc_id AS concept, text FROM documents) d USING (concept)"
CATALOG_IC = """,
own AS (SELECT 'part:' || l_partkey AS concept, count(*) AS n FROM lineitem GROUP BY 1),
inst AS (SELECT c.ancestor AS concept, sum(own.n) AS n FROM closure c JOIN own USING (concept) WHERE c.ontology = 'catalog' GROUP BY 1),
pinst AS (SELECT c.concept, coalesce(inst.n, 0) AS n, coalesce(inst.n, 0)::double / (SELECT sum(n) FROM own) AS p FROM concepts c LEFT JOIN inst USING (concept) WHERE c.ontology = 'catalog')
"""
