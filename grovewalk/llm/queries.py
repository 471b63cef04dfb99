"""The queries of the training-data operators, over whole tables, and the SQL of those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grovewalk.llm import bpe_codec, embedding_tiles, language_id, license_scan, line_dedup, ogg_media, pseudo_likelihood, simhash_gray, source_mix, toxicity_pu
from grovewalk.llm.common import load


def tokenizer_path(name: str = "byte_bpe_50k.json") -> str:
    from grovewalk import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan(load(spark, sf_dir, "documents"))


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = line_dedup.without_repeats(load(spark, sf_dir, "documents").select("doc_id", "text"), passages=True)
    return done.select("doc_id", "n_lines", "n_removed_lines", "n_removed_chunks", F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("clean_sha256"))


def op3_ogg_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ogg_media.read_back(ogg_media.store(load(spark, sf_dir, "documents")))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = language_id.train(docs, language_id.fold(4) != 2)
    return language_id.identify(docs, model).select("doc_id", (language_id.fold(4) == 2).alias("held_out"), "lang_pred", "score")


def op5_pseudo_likelihood(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return pseudo_likelihood.score(docs, pseudo_likelihood.train(docs))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    model = toxicity_pu.train(docs, load(spark, sf_dir, "labels"), toxicity_pu.fold(5) != 0)
    return toxicity_pu.score(docs, model).select("doc_id", (toxicity_pu.fold(5) == 0).alias("held_out"), "score", "predicted")


def op7_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source_mix.mix(load(spark, sf_dir, "documents")).drop("row_key")


def op8_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe_codec.token_digests(load(spark, sf_dir, "documents"), tokenizer_path())


def op9_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = simhash_gray.simhash_groups(load(spark, sf_dir, "documents"))
    return groups.select("doc_id", simhash_gray.hex_fingerprint(F.col("fp")).alias("fingerprint"), "component_id")


def op10_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_tiles.embedding_groups(load(spark, sf_dir, "embeddings"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    ops = (op1_license_scan, op2_line_dedup, op3_ogg_media, op4_language_id, op5_pseudo_likelihood, op6_toxicity, op7_source_mix, op8_bpe_codec, op9_simhash, op10_embedding_dedup, pipeline)
    return {f.__name__: f for f in ops}


OP7_SQL = r"""
WITH base AS (
  SELECT doc_id, source, text, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
         CAST('0x' || substr(md5('11:' || coalesce(CAST(doc_id AS VARCHAR), '') || ':' || md5(coalesce(text, ''))), 1, 15) AS BIGINT) AS key
  FROM documents),
sources AS (
  SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY encode(source) NULLS LAST) AS sid
  FROM base GROUP BY source),
weighted AS (
  SELECT *, ((sid - 1) % 3 + 1)::DOUBLE AS weight, 3.0::DOUBLE * source_size AS most, sum(source_size) OVER () AS total FROM sources),
ordered AS (
  SELECT *, most / weight AS full_at,
         (total - coalesce(sum(most) OVER w, 0)) / (sum(weight) OVER () - coalesce(sum(weight) OVER w, 0)) AS level
  FROM weighted WINDOW w AS (ORDER BY most / weight, sid ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
leveled AS (SELECT arg_min(level, full_at) AS level FROM ordered WHERE level <= full_at),
plan AS (
  SELECT source, source_size, least(most, coalesce(weight * leveled.level, most)) AS target,
         CAST(round(least(most, coalesce(weight * leveled.level, most))) AS BIGINT) AS budget
  FROM ordered, leveled),
rows_at AS (
  SELECT b.doc_id, b.size, p.source_size, p.target,
         CASE WHEN p.source_size > 0 THEN p.budget // p.source_size ELSE 0 END AS passes, p.budget,
         coalesce(sum(b.size) OVER (PARTITION BY b.source ORDER BY b.key, b.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS preceding_words
  FROM base b JOIN plan p ON b.source IS NOT DISTINCT FROM p.source)
SELECT doc_id, size, source_size, target,
       CAST(passes * size + greatest(0, least(size, budget - passes * source_size - preceding_words)) AS BIGINT) AS taken
FROM rows_at
"""

OP10_SQL = """
WITH RECURSIVE usable AS (
  SELECT vec_id, label, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL),
fit AS (SELECT * FROM usable WHERE list_bool_and(list_transform(v, lambda x: x IS NOT NULL AND isfinite(x))) AND list_bool_or(list_transform(v, lambda x: x <> 0))),
normed AS (SELECT vec_id, label, v, sqrt(list_dot_product(v, v)) AS n FROM fit),
links AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM normed a JOIN normed b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.v) = len(b.v)
  WHERE list_dot_product(a.v, b.v) / (a.n * b.n) >= 0.93),
reach AS (
  SELECT vec_id AS node, vec_id AS seen FROM embeddings
  UNION SELECT r.node, l.b FROM reach r JOIN links l ON l.a = r.seen),
least_of AS (SELECT node, min(seen) AS component_id FROM reach GROUP BY node),
many AS (SELECT a, count(*) AS n FROM links GROUP BY a)
SELECT e.vec_id, coalesce(m.n, 0)::BIGINT AS n_links, l.component_id, l.component_id = e.vec_id AS kept
FROM embeddings e JOIN least_of l ON l.node = e.vec_id LEFT JOIN many m ON m.a = e.vec_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op7_source_mix": OP7_SQL, "op10_embedding_dedup": OP10_SQL}
