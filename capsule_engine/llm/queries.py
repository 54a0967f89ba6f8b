"""One query per operator, over its whole table, and the SQL of those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chroma, glob_urls, mixing, multi_index, packing, rank_language, simhash, template_html, token_files, toxicity
from ._common import table


def op1_nnls_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def op2_pareto_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op3_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_files.write_tokens(table(spark, sf_dir, "documents")).documents()


def op4_simhash_pigeonring(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", simhash.as_hex(F.col("fp")).alias("fingerprint"), "component_id")


def op5_chroma_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The vectors of `embeddings`, rendered as recordings of 64 tones, are the media column; excerpts of those whose id is
    divisible by 50 are looked for in all recordings."""
    media = table(spark, sf_dir, "embeddings")
    prints = chroma.fingerprints(media, "vec_id", "embedding", chroma.render)
    asked = chroma.fingerprints(media.where(F.col("vec_id") % 50 == 0), "vec_id", "embedding", lambda v: chroma.excerpt(chroma.render(v)))
    return chroma.align(prints, asked)


def op6_template_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    return template_html.extract(table(spark, sf_dir, "pages"))


def op7_rank_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    held_out = rank_language.id_remainder(F.col("doc_id"), 3) == 1
    profiles = rank_language.learn(docs, ~held_out)
    return rank_language.identify(docs, profiles).select("doc_id", held_out.alias("held_out"), "lang_pred", "score")


def op8_glob_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return glob_urls.judge(table(spark, sf_dir, "pages"))


def op9_subword_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    texts, marks = toxicity.training_rows(docs, table(spark, sf_dir, "labels"), rank_language.id_remainder(F.col("l_id"), 5) != 0)
    scored = toxicity.score(docs, toxicity.fit(texts, marks))
    return scored.select("doc_id", (rank_language.id_remainder(F.col("doc_id"), 5) == 0).alias("held_out"), "score", "predicted")


def op10_multi_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return multi_index.search(table(spark, sf_dir, "embeddings"))


QUERIES = {
    f.__name__: f
    for f in (
        op1_nnls_packing,
        op2_pareto_mixing,
        op3_token_files,
        op4_simhash_pigeonring,
        op5_chroma_fingerprints,
        op6_template_html,
        op7_rank_language,
        op8_glob_urls,
        op9_subword_toxicity,
        op10_multi_index,
    )
}

_MIX_SQL = r"""
WITH d AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents
), s AS (
  SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source
), w AS (
  SELECT source, source_size, ((row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 + 1)::DOUBLE AS weight FROM s
), r AS (
  SELECT *, (sum(source_size) OVER ())::BIGINT AS all_size, sum(weight) OVER () AS all_weight,
    coalesce(sum(source_size) OVER o, 0)::BIGINT AS full_size, coalesce(sum(weight) OVER o, 0.0) AS full_weight
  FROM w WINDOW o AS (ORDER BY source_size / weight, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), l AS (
  SELECT *, (all_size - 3.0::DOUBLE * full_size) / (all_weight - full_weight) AS lvl FROM r
), f AS (
  SELECT *, min(CASE WHEN lvl * weight <= 3.0::DOUBLE * source_size THEN source_size / weight END) OVER () AS from_room FROM l
), g AS (
  SELECT *, (SELECT x.lvl FROM f x WHERE x.source_size / x.weight = x.from_room ORDER BY x.source IS NULL, x.source LIMIT 1) AS level FROM f
), t AS (
  SELECT source, source_size, CASE WHEN from_room IS NULL OR source_size / weight < from_room THEN 3.0::DOUBLE * source_size ELSE level * weight END AS target FROM g
), e AS (
  SELECT d.doc_id, d.source, d.size, t.source_size, t.target, CASE WHEN d.size > 0 THEN t.target / t.source_size ELSE 0.0::DOUBLE END AS rate,
    (('0x' || substr(md5('17:' || coalesce(d.doc_id::VARCHAR, 'null')), 1, 13))::BIGINT::DOUBLE + 0.5::DOUBLE) / 4503599627370496.0::DOUBLE AS u
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source
), p AS (
  SELECT *, floor(rate) AS sure, rate - floor(rate) AS p FROM e
), q AS (
  SELECT *, target - sum(sure * size) OVER (PARTITION BY source) AS rest, CASE WHEN p > 0 THEN (u / (1 - u)) / (p / (1 - p)) END AS odds FROM p
), c AS (
  SELECT *, sum(CASE WHEN p > 0 THEN size ELSE 0 END) OVER (PARTITION BY source ORDER BY odds NULLS LAST, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS until FROM q
), h AS (
  SELECT *, p > 0 AND until <= rest AS head FROM c
), x AS (
  SELECT source, first(rest) - coalesce(sum(size) FILTER (WHERE head), 0) AS gap FROM h GROUP BY source
), n AS (
  SELECT h.source, min(struct_pack(o := abs(size - gap), d := odds, i := doc_id, s := size)) AS best
  FROM h JOIN x ON h.source IS NOT DISTINCT FROM x.source WHERE p > 0 AND NOT head AND abs(size - gap) < gap GROUP BY 1
)
SELECT h.doc_id, h.size, source_size, target,
  ((sure + CASE WHEN head OR (p > 0 AND best IS NOT NULL AND odds = best.d AND doc_id = best.i AND h.size = best.s) THEN 1 ELSE 0 END) * h.size)::BIGINT AS taken
FROM h LEFT JOIN n ON h.source IS NOT DISTINCT FROM n.source
"""

_URL_SQL = r"""
WITH u AS (
  SELECT page_id, CASE WHEN strpos(coalesce(url, ''), '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages
), c AS (
  SELECT page_id, regexp_extract(rest, '^[^?#]*') AS rest FROM u
), p AS (
  SELECT page_id, translate(regexp_extract(rest, '^[^/]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    CASE WHEN strpos(rest, '/') > 0 THEN substr(rest, strpos(rest, '/')) ELSE '' END AS path FROM c
), r AS (
  SELECT * FROM (VALUES ('block', 'net', '/'), ('allow', 'example.net', '/en/'), ('block', 'example.com', '/de/'), ('allow', 'org', '/fr/')) v(act, rhost, rpath)
), m AS (
  SELECT page_id, host, path, (SELECT r.rhost || r.rpath FROM r WHERE ('.' || host) LIKE ('%.' || r.rhost) AND starts_with(path, r.rpath) ORDER BY length(r.rhost || r.rpath) DESC LIMIT 1) AS rule FROM p
)
SELECT page_id, host, path, rule, CASE WHEN rule IS NOT NULL THEN (SELECT act FROM r WHERE r.rhost || r.rpath = rule)
  WHEN ('.' || host || path) LIKE '%.ads-track.%' OR ('.' || host || path) LIKE '%.free-bets.%' OR ('.' || host || path) LIKE '%.casino%' OR ('.' || host || path) LIKE '%.doubleclick.%' THEN 'block'
  ELSE 'allow' END AS verdict
FROM m
"""

ORACLE_SQL = {"op2_pareto_mixing": _MIX_SQL, "op8_glob_urls": _URL_SQL}
