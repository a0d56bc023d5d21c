"""The queries of this subpackage and, where SQL can say the same, their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import ann, byte_bpe, cover_tree, mixing, near_dedup, pii, secret_scan, substring_chains, token_counts, toxicity
from .common import table

Query = Callable[[SparkSession, str], DataFrame]


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.token_counts(table(spark, sf_dir, "documents"))


def op2_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.round_trip(table(spark, sf_dir, "documents"))


def op3_substring_chains(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_chains.passages(table(spark, sf_dir, "documents"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.personal_data(table(spark, sf_dir, "documents"))


def op6_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(table(spark, sf_dir, "documents"), k=4, percent=80)


def op7_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mixture(table(spark, sf_dir, "documents"))


def op8_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings")
    return ann.search(rows, rows.where(F.col("vec_id") % 20 == 0))


def op9_embedding_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cover_tree.near_duplicates(table(spark, sf_dir, "embeddings"))


def op10_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.secret_spans(table(spark, sf_dir, "documents"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES: dict[str, Query] = {f.__name__: f for f in (op1_token_counts, op2_byte_bpe, op3_substring_chains, op4_toxicity, op5_personal_data, op6_near_duplicates, op7_mixture, op8_neighbours, op9_embedding_duplicates, op10_secrets, pipeline)}

_COMPONENTS = """
reach AS (
  SELECT u AS node, v AS other FROM sym
  UNION
  SELECT r.node, s.v FROM reach r JOIN sym s ON r.other = s.u
), smallest AS (SELECT node, min(other) AS low FROM reach GROUP BY node)"""

OP6_SQL = rf"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS words FROM documents
), s AS (
  SELECT doc_id, unnest(list_distinct(CASE WHEN len(words) = 0 THEN [] WHEN len(words) < 4 THEN [array_to_string(words, ' ')]
    ELSE list_transform(range(1, len(words) - 2), lambda i: words[i] || ' ' || words[i + 1] || ' ' || words[i + 2] || ' ' || words[i + 3]) END)) AS g FROM w
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id
), pairs AS (
  SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2
), linked AS (
  SELECT u, v FROM pairs JOIN n x ON x.doc_id = u JOIN n y ON y.doc_id = v WHERE 100 * c >= 80 * (x.n + y.n - c)
), sym AS (SELECT u, v FROM linked UNION SELECT v, u FROM linked), {_COMPONENTS}
SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, least(w.doc_id, coalesce(low, w.doc_id)) AS component_id, low IS NULL OR w.doc_id <= low AS kept
FROM w LEFT JOIN n USING (doc_id) LEFT JOIN smallest ON node = w.doc_id
"""

OP7_SQL = rf"""
WITH sized AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size FROM documents
), sums AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, CAST((row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 + 1 AS BIGINT) AS weight FROM sized GROUP BY source
), ordered AS (
  SELECT *, 3 * source_size AS cap, sum(source_size) OVER () AS total, sum(weight) OVER () AS weights,
    coalesce(sum(3 * source_size) OVER o, 0) AS cap_before, coalesce(sum(weight) OVER o, 0) AS weight_before
  FROM sums WINDOW o AS (ORDER BY 3 * source_size / weight, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), flagged AS (SELECT *, weight * (total - cap_before) > cap * (weights - weight_before) AS capped FROM ordered
), rests AS (
  SELECT *, total - sum(CASE WHEN capped THEN cap ELSE 0 END) OVER () AS rest, sum(CASE WHEN capped THEN 0 ELSE weight END) OVER () AS rest_weight FROM flagged
), rates AS (
  SELECT source, source_size, CASE WHEN capped THEN CAST(cap AS DOUBLE) ELSE coalesce(CAST(weight * rest AS DOUBLE) / nullif(CAST(rest_weight AS DOUBLE), 0), 0) END AS target FROM rests
), rated AS (SELECT *, CASE WHEN source_size > 0 THEN least(3.0, target / source_size) ELSE 0 END AS rate FROM rates), drawn AS (
  SELECT doc_id, sized.source, size, source_size, target, rate, CAST('0x' || substr(md5('{mixing.SEED}|' || coalesce(CAST(doc_id AS VARCHAR), 'null')), 1, 13) AS BIGINT) / 4503599627370496.0 AS u
  FROM sized JOIN rated ON sized.source IS NOT DISTINCT FROM rated.source
), turns AS (
  SELECT source, target, range AS spin, sum(size * (floor(rate) + CASE WHEN u + range / CAST({mixing.SPINS} AS DOUBLE) - CASE WHEN u + range / CAST({mixing.SPINS} AS DOUBLE) >= 1 THEN 1 ELSE 0 END < rate - floor(rate) THEN 1 ELSE 0 END)) AS words
  FROM drawn, range({mixing.SPINS}) GROUP BY ALL
), spins AS (SELECT source, spin FROM turns QUALIFY row_number() OVER (PARTITION BY source ORDER BY abs(words - target), spin) = 1)
SELECT doc_id, CAST(size AS BIGINT) AS size, source_size, target,
  CAST(size * (floor(rate) + CASE WHEN u + spin / CAST({mixing.SPINS} AS DOUBLE) - CASE WHEN u + spin / CAST({mixing.SPINS} AS DOUBLE) >= 1 THEN 1 ELSE 0 END < rate - floor(rate) THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM drawn JOIN spins ON drawn.source IS NOT DISTINCT FROM spins.source
"""

OP9_SQL = f"""
WITH RECURSIVE e AS (
  SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS v FROM embeddings
), ok AS (
  SELECT * FROM e WHERE label IS NOT NULL AND v IS NOT NULL AND len(list_filter(v, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(v, lambda x: x <> 0)) > 0
), pairs AS (
  SELECT a.vec_id AS u, b.vec_id AS v FROM ok a JOIN ok b ON a.label = b.label AND a.vec_id < b.vec_id AND list_cosine_similarity(a.v, b.v) >= 0.93
), sym AS (SELECT u, v FROM pairs UNION SELECT v, u FROM pairs), {_COMPONENTS},
links AS (SELECT u, count(*) AS n FROM sym GROUP BY u)
SELECT vec_id, coalesce(n, 0) AS n_links, least(vec_id, coalesce(low, vec_id)) AS component_id, low IS NULL OR vec_id <= low AS kept
FROM e LEFT JOIN links ON u = vec_id LEFT JOIN smallest ON node = vec_id
"""

ORACLES: dict[str, str] = {"op6_near_duplicates": OP6_SQL, "op7_mixture": OP7_SQL, "op9_embedding_duplicates": OP9_SQL}
