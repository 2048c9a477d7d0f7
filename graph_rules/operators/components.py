"""Connected components of an edge table, as a relational fixpoint.

Alternates two steps until the edge set is stable: every node hands its larger
neighbours to its smallest one, then every node hands its smaller neighbours and itself
to the smallest.  Both are a grouped minimum plus an equi-join, so hub nodes are
pre-aggregated and the join side of a hub can be split by adaptive execution.  The number
of rounds grows with the logarithm of the diameter.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..plans.staging import Staged


def _hand_over(edges: DataFrame, upward: bool) -> DataFrame:
    """One step. ``edges`` holds (a, b) with a > b."""
    if upward:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    else:
        both = edges
    low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    joined = both.join(low, "a")
    if upward:
        out = joined.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    else:
        out = joined.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(
            low.select("a", F.col("m").alias("b")))
    return out.where("a > b").distinct()


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(node, root) for every node that occurs in ``edges``; root is the smallest node it reaches.

    Null ends and loops are ignored for linking; an empty table gives an empty result.
    """
    pairs = edges.where(F.col(a).isNotNull() & F.col(b).isNotNull()).select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b"))
    loops = pairs.where("a = b").select(F.col("a").alias("node"))
    now = Staged(pairs.where("a > b").distinct(), "edges")
    finger = [F.count("*").alias("n"), F.coalesce(F.expr("sum(cast(xxhash64(a, b) as decimal(38,0)))"), F.lit(0).cast("decimal(38,0)")).alias("h")]
    before = now.df.agg(*finger).first()
    for _ in range(max_rounds):
        if not before["n"]:
            break
        new = Staged(_hand_over(_hand_over(now.df, True), False), "edges")
        now.drop()
        now, after = new, new.df.agg(*finger).first()
        if (after["n"], after["h"]) == (before["n"], before["h"]):
            break
        before = after
    else:
        raise RuntimeError("components did not settle")
    stars = now.df
    roots = stars.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct()
    linked = stars.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(roots)
    alone = loops.distinct().join(linked, "node", "left_anti")
    return linked.unionByName(alone.select("node", F.col("node").alias("root")))
