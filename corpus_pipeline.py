"""A corpus pipeline: quality rules, line dedup, near-dedup, decontamination, packing.

Each stage reads what the one before has kept, and writes Parquet that the next one rereads.
"""

from __future__ import annotations

from graph_rules import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession, functions as F

from graph_rules.llm import decontaminate, line_dedup, near_dedup, packing, quality_rules
from graph_rules.plans.staging import Staged, scope

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules keep.

    The verdict is carried beside each text, so no text is shuffled.  Null texts and texts of few words fail the rules; repeated rows are judged each;
    an empty table stays empty.
    """
    return quality_rules.apply_quality_rules(docs.select(*COLUMNS), carry=COLUMNS[1:]).where("kept").select(*COLUMNS)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the lines that many share; n_chars follows the text.

    Every row stays, null text becomes empty; rows that repeat an id are one document; an empty table stays empty.
    """
    return line_dedup.drop_repeated_lines(docs.select(*COLUMNS)).withColumn(
        "n_chars", F.char_length("text").cast("bigint")).select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates: the smallest id that is not null, then any one of its rows.

    Rows get numbers of their own, so that rows with null or repeated ids are told apart and leave one of each group, too.  Texts without words
    are near-duplicates of nothing and stay; an empty table stays empty.
    """
    numbered = Staged(docs.select(*COLUMNS, F.monotonically_increasing_id().alias("row")), "numbered")
    found = near_dedup.near_duplicates(numbered.df.withColumnRenamed("doc_id", "name"), id_col="row", carry=("name",))
    groups = Staged(found.select("component_id", F.col("doc_id").alias("row"), F.struct(F.col("name").isNull().alias("unnamed"), "name", F.col("doc_id").alias("row")).alias("place")), "near-groups")
    first = groups.df.groupBy("component_id").agg(F.min("place").alias("first"))
    gone = groups.df.join(first, "component_id").where(F.col("place") != F.col("first")).select("row")
    return numbered.df.join(gone, "row", "left_anti").select(*COLUMNS)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that contain no benchmark item, found and dropped in one narrow pass.

    Null and wordless texts stay; repeated rows are judged each; an empty table of documents stays empty, one of items drops nothing.
    """
    return decontaminate.without_items(docs.select(*COLUMNS), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Placement of every piece of every document in windows of 2048 ids.

    Null text is one piece of the end id; repeated rows are placed each; an empty table has no pieces.
    """
    return packing.pack_documents(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [
    ("quality rules", quality),
    ("line dedup", lines),
    ("MinHash near-dedup", near_duplicates),
    ("benchmark decontamination", decontaminated),
    ("best-fit packing", packed),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    for name, stage in STAGES:
        with scope():
            now = Staged(stage(spark, docs, sf_dir), "pipeline").keep()
        if before is not None:
            before.drop()
        docs, before = now.df, now
    return docs
