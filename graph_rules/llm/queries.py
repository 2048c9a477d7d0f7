"""Queries of the text operators and, where SQL can state them, their oracles."""

from __future__ import annotations

from collections.abc import Callable

from graph_rules import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession, functions as F

from . import decontaminate, language_id, licenses, line_dedup, near_dedup, packing, pii, quality_rules, quality_score, sharding


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = _table(spark, sf_dir, "labels").where(~language_id.held_out())
    scored = quality_score.score_quality(_table(spark, sf_dir, "documents"), labels)
    return scored.select("doc_id", language_id.held_out().alias("held_out"), "score",
                         (F.col("score") >= quality_score.THRESHOLD).cast("int").alias("predicted"))


def op2_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = packing.pack_documents(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op3_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    return sharding.shuffle_into_shards(docs).select(
        "doc_id", "size", F.crc32(F.encode(F.coalesce("text", F.lit("")), "UTF-8")).alias("text_crc32"), F.lit("rows").alias("law"),
        "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    return line_dedup.drop_repeated_lines(docs).select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.apply_quality_rules(_table(spark, sf_dir, "documents")).drop("distance")


def op6_contained_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contained_items(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark")).select(
        "doc_id", "item_id", "n_item_shingles", "n_shared")


def op7_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(_table(spark, sf_dir, "documents"))


def op8_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    model = language_id.train(docs.where(~language_id.held_out()))
    return language_id.identify(docs, model).select("doc_id", language_id.held_out().alias("held_out"), "lang_pred", "score")


def op9_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.extract(_table(spark, sf_dir, "documents"))
    return found.select("doc_id", *[pii.count_of(F.col("base"), k).alias(f"n_{k}") for k in pii.KINDS],
                        F.sha2(pii.written(F.col("base")), 256).alias("base_sha256"),
                        pii.written(F.array_sort(F.array_union("base", "added"))).alias("spans"),
                        F.size(F.array_union("base", "added")).cast("bigint").alias("n_spans"))


def op10_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text", F.concat_ws("/", F.lit(""), "source", F.col("doc_id").cast("string")).alias("path"))
    return licenses.scan_licenses(docs).withColumn("score", F.round("score", 6))


_SPACES = r"\x20\x09-\x0D"
_LOWERED = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

_SQL_OP4 = f"""
WITH lines AS (
  SELECT doc_id, u.i AS i, u.line AS line FROM (
    SELECT doc_id, unnest(list_transform(string_split(coalesce(text, ''), chr(10)), lambda x, i: {{'i': i, 'line': x}})) AS u FROM documents)),
keyed AS (
  SELECT *, {_LOWERED.format(f"regexp_replace(regexp_replace(line, '^[{_SPACES}]+', ''), '[{_SPACES}]+$', '')")} AS k FROM lines),
shared AS (
  SELECT k, max(doc_id) AS keeper FROM keyed WHERE length(k) >= 40 GROUP BY k HAVING count(DISTINCT doc_id) >= 5),
marked AS (
  SELECT keyed.*, (shared.k IS NOT NULL AND doc_id <> keeper) AS gone FROM keyed LEFT JOIN shared ON keyed.k = shared.k)
SELECT doc_id, count(*)::BIGINT AS n_lines, sum(gone::INT)::BIGINT AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""

_SQL_WORDS = f"regexp_extract_all({_LOWERED.format('text')}, '[^{_SPACES}]+')"

_SQL_OP6 = f"""
WITH items AS (SELECT item_id, w, least(5, len(w)) AS k FROM (SELECT DISTINCT item_id, text, {_SQL_WORDS} AS w FROM benchmark) WHERE len(w) > 0),
item_shingles AS (
  SELECT DISTINCT item_id, k, array_to_string(w[p : p + k - 1], ' ') AS s
  FROM (SELECT item_id, w, k, unnest(range(1, len(w) - k + 2)) AS p FROM items)),
sizes AS (SELECT item_id, count(*) AS n FROM item_shingles GROUP BY item_id),
docs AS (SELECT doc_id, {_SQL_WORDS} AS w FROM documents),
doc_shingles AS (
  SELECT DISTINCT doc_id, k, array_to_string(w[p : p + k - 1], ' ') AS s
  FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS p FROM docs, (SELECT DISTINCT k FROM item_shingles) WHERE len(w) >= k))
SELECT d.doc_id, i.item_id, any_value(n)::BIGINT AS n_item_shingles, count(*)::BIGINT AS n_shared
FROM doc_shingles d JOIN item_shingles i ON d.k = i.k AND d.s = i.s JOIN sizes ON sizes.item_id = i.item_id
GROUP BY d.doc_id, i.item_id HAVING 100 * count(*) >= 75 * any_value(n)
"""

_SQL_OP7 = f"""
WITH RECURSIVE docs AS (SELECT doc_id, {_SQL_WORDS} AS w FROM documents),
shingles AS (
  SELECT DISTINCT doc_id, array_to_string(w[p : p + least(5, len(w)) - 1], ' ') AS s
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS p FROM docs WHERE len(w) > 0)),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
links AS (
  SELECT a.doc_id AS x, b.doc_id AS y FROM shingles a JOIN shingles b ON a.s = b.s AND a.doc_id <> b.doc_id
  JOIN sizes na ON na.doc_id = a.doc_id JOIN sizes nb ON nb.doc_id = b.doc_id
  GROUP BY a.doc_id, b.doc_id HAVING 100 * count(*) >= 75 * (any_value(na.n) + any_value(nb.n) - count(*))),
reach AS (
  SELECT doc_id AS x, doc_id AS y FROM documents
  UNION
  SELECT reach.x, links.y FROM reach JOIN links ON links.x = reach.y)
SELECT d.doc_id, coalesce(any_value(n), 0)::BIGINT AS n_shingles, min(reach.y)::BIGINT AS component_id, d.doc_id = min(reach.y) AS kept
FROM documents d LEFT JOIN sizes ON sizes.doc_id = d.doc_id JOIN reach ON reach.x = d.doc_id GROUP BY d.doc_id
"""


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_quality": op1_quality,
        "op2_pack": op2_pack,
        "op3_shards": op3_shards,
        "op4_line_dedup": op4_line_dedup,
        "op5_quality_rules": op5_quality_rules,
        "op6_contained_items": op6_contained_items,
        "op7_near_dedup": op7_near_dedup,
        "op8_language": op8_language,
        "op9_pii": op9_pii,
        "op10_licenses": op10_licenses,
    }


def oracle_sql() -> dict[str, str]:
    return {"op4_line_dedup": _SQL_OP4, "op6_contained_items": _SQL_OP6, "op7_near_dedup": _SQL_OP7}
