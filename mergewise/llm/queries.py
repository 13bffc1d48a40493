"""The registered queries of the corpus operators, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mergewise.llm import decontaminate, katz, language_id, lattice_dedup, mixing, ngram_join, quality, secrets, url_filter, warc
from mergewise.llm.common import held_out

SITE_RULES = (
    url_filter.site_rule("block", "com", "/en/"), url_filter.site_rule("allow", "example.com", "/en/7"), url_filter.site_rule("allow", "net", "/de/"),
    url_filter.site_rule("block", "example.net", "/de/8"), url_filter.site_rule("block", "org", "/es/"),
)
#: Words that block a URL that no site rule decides.
BLOCKED_WORDS = ("spam", "pills", "casino", "poker", "porn", "viagra", "xxx")


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def op1_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    rules = [*SITE_RULES, *(url_filter.word_rule("block", w) for w in BLOCKED_WORDS)]
    return url_filter.filter_urls(_read(spark, sf_dir, "pages"), "page_id", "url", rules).select("page_id", "host", "path", "rule", "verdict")


def op2_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = secrets.scan_secrets(_read(spark, sf_dir, "documents"), "doc_id", "text", owner_col="source", repo_col="doc_id")
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return out.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(secrets.span_text("base"), 256).alias("base_sha256"), secrets.span_text("spans").alias("spans"), "n_live", "n_example")


def op3_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_sources(_read(spark, sf_dir, "documents"), "doc_id", "source", "text").select("doc_id", "size", "source_size", "target", "taken")


def op4_katz_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = katz.score_texts(_read(spark, sf_dir, "documents"), "doc_id", "text", train=~held_out("doc_id", 7, 2))
    return scored.select("doc_id", (~F.col("trained")).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")


def op5_lattice_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice_dedup.near_duplicates(_read(spark, sf_dir, "embeddings"), "vec_id", "embedding", "label")


def op6_warc_derivatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.derive(_read(spark, sf_dir, "pages"), "page_id", "url", "html")


def op7_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.similar_components(_read(spark, sf_dir, "documents"), "doc_id", "text")


def op8_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.find_leaks(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "benchmark"), "doc_id", "text")


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents").withColumn("held_out", held_out("doc_id", 4, 2))
    model = language_id.train(docs.where(~F.col("held_out")), "doc_id", "text", "lang")
    return language_id.predict(docs, "doc_id", "text", model, ("held_out",))


def op10_quality_gam(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = quality.classify(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "labels"), "doc_id", "text", "quality", learn=~held_out("_id", 5, 0))
    return scored.select("doc_id", held_out("doc_id", 5, 0).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def queries() -> dict:
    return {f.__name__: f for f in (op1_url_filters, op2_secret_scans, op3_source_mixing, op4_katz_scoring, op5_lattice_dedup, op6_warc_derivatives, op7_ngram_jaccard_join, op8_benchmark_decontamination, op9_language_id, op10_quality_gam)}


_URL_SQL = rf"""
WITH parts AS (
  SELECT page_id, url, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages
), named AS (
  SELECT page_id, rest, coalesce(regexp_extract(rest, '^[^/?#]*'), '') AS raw FROM parts
), split AS (
  SELECT page_id, translate(raw, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    coalesce(regexp_extract(substr(coalesce(rest, ''), length(raw) + 1), '^[^?#]*'), '') AS path FROM named
), ruled AS (
  SELECT *, CASE
    WHEN (host = 'example.com' OR host LIKE '%.example.com') AND starts_with(path, '/en/7') THEN 'example.com/en/7'
    WHEN (host = 'example.net' OR host LIKE '%.example.net') AND starts_with(path, '/de/8') THEN 'example.net/de/8'
    WHEN (host = 'com' OR host LIKE '%.com') AND starts_with(path, '/en/') THEN 'com/en/'
    WHEN (host = 'net' OR host LIKE '%.net') AND starts_with(path, '/de/') THEN 'net/de/'
    WHEN (host = 'org' OR host LIKE '%.org') AND starts_with(path, '/es/') THEN 'org/es/' END AS rule
  FROM split
)
SELECT page_id, host, path, rule, CASE
  WHEN rule IN ('example.com/en/7', 'net/de/') THEN 'allow' WHEN rule IS NOT NULL THEN 'block'
  WHEN regexp_matches(translate(host || path, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '(^|[^a-z0-9])({"|".join(BLOCKED_WORDS)})($|[^a-z0-9])') THEN 'block'
  ELSE 'allow' END AS verdict
FROM ruled"""


_REACH = """u AS (SELECT x, y FROM l UNION SELECT y, x FROM l), r(id, m) AS (SELECT x, x FROM u UNION SELECT u.y, r.m FROM r JOIN u ON u.x = r.id), c AS (SELECT id, min(m) AS m FROM r GROUP BY id)"""

_LATTICE_SQL = f"""
WITH RECURSIVE e AS (SELECT DISTINCT vec_id, label, embedding::DOUBLE[] AS v FROM embeddings WHERE embedding IS NOT NULL AND label IS NOT NULL AND len(embedding) > 0
  AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
l AS (SELECT a.vec_id AS x, b.vec_id AS y FROM e a JOIN e b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.v) = len(b.v)
  WHERE list_dot_product(a.v, b.v) >= 0.93 * sqrt(list_dot_product(a.v, a.v) * list_dot_product(b.v, b.v))),
{_REACH}
SELECT vec_id, (SELECT count(*) FROM l WHERE x = vec_id) AS n_links, coalesce((SELECT m FROM c WHERE id = vec_id), vec_id) AS component_id, coalesce((SELECT m FROM c WHERE id = vec_id), vec_id) = vec_id AS kept FROM embeddings"""

_JACCARD_SQL = rf"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^ 	-
]+') AS w FROM documents),
i AS (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM d WHERE len(w) > 0),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + 4], ' ') AS g FROM i),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS k FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
l AS (SELECT x, y FROM p JOIN n na ON x = na.doc_id JOIN n nb ON y = nb.doc_id WHERE 100 * k >= 80 * (na.n + nb.n - k)),
{_REACH}
SELECT doc_id, coalesce(n.n, 0) AS n_shingles, coalesce(c.m, doc_id) AS component_id FROM d LEFT JOIN n USING (doc_id) LEFT JOIN c ON c.id = doc_id"""


def oracle_sql() -> dict[str, str]:
    return {"op1_url_filters": _URL_SQL, "op5_lattice_dedup": _LATTICE_SQL, "op7_ngram_jaccard_join": _JACCARD_SQL}
