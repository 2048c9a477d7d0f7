"""Two-pass external shuffle into shards of equal row counts.

Pass one writes every record with a seeded hash of its id and place (the scatter).  The hash deals
records uniformly into buckets of about ``BUCKET_BYTES``; the bucket sizes give each bucket its first
global position.  Pass two brings a bucket together, draws a Fisher-Yates permutation of its records
and numbers them; shards are equal ranges of the global positions, so their row counts differ by at
most one ("rows" law).  The hash takes in the place of the record in the staged file layout, so copies of
one record spread evenly.

Defined results: null or empty text has size 8; a very long text is one record, whole, in its bucket; null ids and repeated rows are records like all others, equal
hashes keep their staged order; an empty table gives no rows; columns called size, shard or slot are replaced, all others are kept under their names.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window, functions as F

from ..plans.staging import Staged
from .columns import fresh

SHARDS, BUCKET_BYTES, SEED, RUN = 24, 32 << 20, 17, 4096


def fisher_yates(n: int, seed: int) -> np.ndarray:
    """A permutation of 0..n-1; numpy's shuffle is a Fisher-Yates shuffle."""
    order = np.arange(n)
    np.random.default_rng(seed).shuffle(order)
    return order


def shuffle_into_shards(docs: DataFrame, shards: int = SHARDS, id_col: str = "doc_id", text_col: str = "text",
                        seed: int = SEED, bucket_bytes: int = BUCKET_BYTES) -> DataFrame:
    """``docs`` with size, shard and slot beside (they replace columns of these names)."""
    names = [c for c in docs.columns if c.lower() not in ("size", "shard", "slot")]
    h, b, first = fresh(docs, "__h", "__b", "__first")
    size = F.coalesce(F.octet_length(F.col(f"`{text_col}`").cast("string")), F.lit(0)).cast("bigint") + 8
    place = F.monotonically_increasing_id()
    scattered = Staged(docs.select(*[F.col(f"`{c}`") for c in names], size.alias("size"),
                                   F.xxhash64(F.lit(seed), F.col(f"`{id_col}`"), place).alias(h)), "scatter")
    total = scattered.df.agg(F.coalesce(F.sum("size"), F.lit(0)).alias("b"), F.count("*").alias("n")).first()
    n_rows, n_buckets = total["n"], max(1, math.ceil(total["b"] / bucket_bytes))
    bucket = F.pmod(h, F.lit(n_buckets)).cast("bigint")
    counts = scattered.df.groupBy(bucket.alias(b)).agg(F.count("*").alias("n")).withColumn("g", F.floor(F.col(b) / RUN).cast("bigint"))
    # running counts in runs of buckets, and over the runs: at 32 MB a bucket, 100 TB make 3 million buckets and 733 runs
    runs = counts.groupBy("g").agg(F.sum("n").alias("m"))
    offsets = runs.select("g", (F.sum("m").over(Window.orderBy("g")) - F.col("m")).alias("before"))
    inside = counts.select("g", b, (F.sum("n").over(Window.partitionBy("g").orderBy(b)) - F.col("n")).alias("within"))
    firsts = inside.join(F.broadcast(offsets), "g").select(b, (F.col("before") + F.col("within")).alias(first))
    dealt = scattered.df.withColumn(b, bucket).join(firsts, b)
    base, extra = divmod(n_rows, shards)

    def permute(pdf: pd.DataFrame) -> pd.DataFrame:
        number = int(pdf[b].iloc[0])
        pdf = pdf.sort_values(h, kind="stable", ignore_index=True)  # arrival order must not matter
        at = int(pdf[first].iloc[0]) + fisher_yates(len(pdf), seed * 1_000_003 + number)
        wide = extra * (base + 1)
        head = at < wide
        pdf["shard"] = np.where(head, at // (base + 1), extra + (at - wide) // max(base, 1)).astype(np.int32)
        pdf["slot"] = np.where(head, at % (base + 1), (at - wide) % max(base, 1))
        return pdf.drop(columns=[b, h, first])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in scattered.df.schema.fields if f.name != h)
    return dealt.groupBy(b).applyInPandas(permute, f"{fields}, shard int, slot bigint")


def write_shards(sharded: DataFrame, path: str, shards: int = SHARDS, fmt: str = "parquet") -> None:
    """One folder a shard, rows in slot order inside each file."""
    sharded.repartitionByRange(shards, "shard", "slot").sortWithinPartitions("shard", "slot").write.partitionBy("shard").format(fmt).save(path)
