"""The registered queries of this subpackage and the SQL they are compared with."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sampleforge.llm import ppm, suffix_levels
from sampleforge.llm.digest import with_neighbours
from sampleforge.llm.license_scan import license_scan
from sampleforge.llm.minhash_forest import Forest, near_duplicates
from sampleforge.llm.packing import pack
from sampleforge.llm.secret_scan import RULES, secret_digest
from sampleforge.llm.tiling import contaminated
from sampleforge.llm.toxicity import toxicity
from sampleforge.llm.url_filter import filter_urls


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(documents(spark, sf_dir), Forest(width=3, percent=85, trees=16))


OP1_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws
  FROM documents),
s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 3 THEN [array_to_string(ws, ' ')]
    ELSE list_transform(range(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2]) END) AS g FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
c AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
link AS (SELECT a, b FROM c JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 85 * (x.n + y.n - c)),
reach(a, b) AS (SELECT doc_id, doc_id FROM w UNION SELECT reach.a, link.b FROM reach JOIN link ON reach.b = link.a),
m AS (SELECT a, min(b) AS m FROM reach GROUP BY a)
SELECT w.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, m AS component_id, w.doc_id = m AS kept
FROM w JOIN m ON m.a = w.doc_id LEFT JOIN n ON n.doc_id = w.doc_id
"""



def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan(documents(spark, sf_dir))


def op3_ppm_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ppm.score(documents(spark, sf_dir), F.crc32(F.col("doc_id").cast("string").cast("binary")) % 10 == 0)


def op4_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_digest(documents(spark, sf_dir))


def _op4_sql() -> str:
    """Per rule: pieces between the matches and the matches give every place."""
    parts = []
    for i, r in enumerate(RULES):
        p = r.pattern.replace("'", "''")
        parts.append(f"""SELECT row, {i} AS ord, '{r.kind}' AS kind, unnest(list_transform(range(1, len(m) + 1), lambda i: {{'s': list_sum(list_transform(g[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i-1], lambda x: length(x))), 0),
  'n': length(m[i]), 'k': length(q[i])}})) AS x
  FROM (SELECT row, regexp_split_to_array(text, '{p}') AS g, regexp_extract_all(text, '{p}') AS m, regexp_extract_all(text, '{p}', {r.group}) AS q FROM d WHERE regexp_matches(text, '{p}'))""")
    least = " ".join(f"WHEN {i} THEN {r.least}" for i, r in enumerate(RULES))
    return f"""
WITH d AS (SELECT row_number() OVER () AS row, doc_id, coalesce(text, '') AS text FROM documents),
x AS ({' UNION ALL '.join(parts)}),
s AS (SELECT row, ord, kind, x.s::BIGINT AS s, (x.s + x.n)::BIGINT AS e FROM x WHERE x.k >= CASE ord {least} END),
a AS (SELECT row, count(*) FILTER (ord = 0) AS n0, count(*) FILTER (ord = 1) AS n1, count(*) FILTER (ord = 2) AS n2,
  string_agg(kind || ':' || s || ':' || e, ',' ORDER BY s, ord) FILTER (ord < 3) AS b, string_agg(kind || ':' || s || ':' || e, ',' ORDER BY s, ord) AS t FROM s GROUP BY row)
SELECT doc_id, coalesce(n0, 0)::BIGINT AS n_assign, coalesce(n1, 0)::BIGINT AS n_access, coalesce(n2, 0)::BIGINT AS n_hex, sha256(coalesce(b, '')) AS base_sha256, coalesce(t, '') AS spans
FROM d LEFT JOIN a USING (row)
"""


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def op6_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_levels.digest(documents(spark, sf_dir))


# Each document's runs of 50 bytes, in hex so that SQL counts bytes; a run's first document keeps it.
OP6_SQL = """
WITH d AS (SELECT row_number() OVER () AS row, doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
w AS (SELECT row, doc_id, i, substr(h, 2 * i + 1, 100) AS s FROM (SELECT row, doc_id, h, unnest(range(0, length(h) // 2 - 49)) AS i FROM d)),
m AS (SELECT s, min(doc_id) AS m FROM w GROUP BY s HAVING min(doc_id) < max(doc_id)),
g AS (SELECT row, i, i - lag(i, 1, -1000) OVER (PARTITION BY row ORDER BY i) AS step, lead(i, 1, i + 1000) OVER (PARTITION BY row ORDER BY i) AS nx FROM w JOIN m USING (s) WHERE m < doc_id),
b AS (SELECT row, unnest(range(i, least(nx, i + 50))) AS p FROM g),
x AS (SELECT row, count(*) AS n FROM b GROUP BY row),
y AS (SELECT row, count(*) FILTER (step > 50) AS k FROM g GROUP BY row),
a AS (SELECT q.row, q.p FROM (SELECT row, unnest(range(0, length(h) // 2)) AS p FROM d WHERE row IN (SELECT row FROM x)) q ANTI JOIN b ON b.row = q.row AND b.p = q.p),
k AS (SELECT row, string_agg(substr(h, 2 * p + 1, 2), '' ORDER BY p) AS kept FROM a JOIN d USING (row) GROUP BY row)
SELECT doc_id, (length(h) // 2)::BIGINT AS n_bytes, coalesce(n, 0)::BIGINT AS n_removed, coalesce(k.k, 0)::BIGINT AS n_spans,
  sha256(unhex(CASE WHEN n IS NULL THEN h ELSE coalesce(kept, '') END)) AS kept_sha256
FROM d LEFT JOIN x USING (row) LEFT JOIN (SELECT row, k FROM y) k USING (row) LEFT JOIN k AS kk USING (row)
"""


def op7_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(documents(spark, sf_dir))


def op8_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return with_neighbours(documents(spark, sf_dir))


# The rules of the contract (host, path start, verdict), and listed hosts of unwanted kinds.
URL_RULES = [("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block")]
URL_LIST = [f"{name}.example.{top}" for name in ("ads-track", "adult-x", "casino-win", "cheap-pills", "free-bets", "spam-farm") for top in ("com", "net", "org")]


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    rules = spark.createDataFrame(URL_RULES, "host string, path string, verdict string")
    listed = spark.createDataFrame([(h, "") for h in URL_LIST], "host string, path string")
    return filter_urls(spark.read.parquet(f"{sf_dir}/pages.parquet"), rules, listed)


OP9_SQL = f"""
WITH u AS (SELECT row_number() OVER () AS row, page_id,
  translate(coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
  coalesce(regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1), '') AS path FROM pages),
r(rh, rp, v) AS (VALUES {", ".join(str(x) for x in URL_RULES)}),
l(lh) AS (VALUES {", ".join(f"('{h}')" for h in URL_LIST)}),
f AS (SELECT row, arg_max(rh || rp, length(rh || rp)) AS rule, arg_max(v, length(rh || rp)) AS v FROM u JOIN r ON (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp) GROUP BY row)
SELECT page_id, host, path, rule, coalesce(v, CASE WHEN EXISTS (SELECT 1 FROM l WHERE host = lh OR ends_with(host, '.' || lh)) THEN 'block' ELSE 'allow' END) AS verdict
FROM u LEFT JOIN f USING (row)
"""


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = (op1_near_duplicates, op2_license_scan, op3_ppm_scores, op4_secret_scan, op5_decontamination, op6_repeated_passages, op7_best_fit_packing, op8_fingerprints, op9_url_filter, op10_toxicity)
    return {f.__name__: f for f in own}


def oracle_sql() -> dict[str, str]:
    return {"op1_near_duplicates": OP1_SQL, "op4_secret_scan": _op4_sql(), "op6_repeated_passages": OP6_SQL, "op9_url_filter": OP9_SQL}
