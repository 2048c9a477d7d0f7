"""Graph simulation: a necessary test for matching, as a local fixpoint and as semi-joins on tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..functions.rules import WILDCARD, Pattern
from ..plans.staging import Staged
from ..sources.graph import PropertyGraph
from .kernel import Host


def simulation(pattern: Pattern, host: Host, dual: bool = False) -> dict[str, set[int]]:
    """Greatest relation in which every outgoing (with ``dual`` also incoming) pattern edge of a variable has a supported host edge."""
    sim = {v: set(host.nodes(label)) for v, label in pattern.vars}
    changed = True
    while changed:
        changed = False
        for s, d, e in pattern.edges:
            keep = {n for n in sim[s] if any(m in sim[d] for m in host.step(n, e, True))}
            if keep != sim[s]:
                sim[s], changed = keep, True
            if dual:
                keep = {n for n in sim[d] if any(m in sim[s] for m in host.step(n, e, False))}
                if keep != sim[d]:
                    sim[d], changed = keep, True
    return sim


def may_match(pattern: Pattern, host: Host, dual: bool = True) -> bool:
    return all(simulation(pattern, host, dual).values())


def simulation_df(graph: PropertyGraph, pattern: Pattern, dual: bool = False) -> DataFrame:
    """(var, node) of the greatest simulation: pairs without support are deleted by semi-joins until the counts settle.

    Counts only fall, so this ends; a round passes a deletion on by one pattern cycle, so a long chain of unsupported nodes takes as many rounds.
    """
    sim = {v: Staged(graph.nodes_with(None if label == WILDCARD else label).select(F.col("node_id").alias("node")), "sim") for v, label in pattern.vars}
    size = {v: s.df.count() for v, s in sim.items()}
    while True:
        before = dict(size)
        for s, d, e in pattern.edges:
            edges = graph.edges_with(None if e == WILDCARD else e).select("src", "dst")
            for var, other, mine, theirs in ((s, d, "src", "dst"), *(((d, s, "dst", "src"),) if dual else ())):
                support = edges.join(sim[other].df.withColumnRenamed("node", theirs), theirs, "left_semi").select(F.col(mine).alias("node"))
                new = Staged(sim[var].df.join(support, "node", "left_semi"), "sim")
                if other != var:
                    sim[var].drop()
                sim[var], size[var] = new, new.df.count()
        if size == before:
            break
    out = None
    for v in pattern.names:
        part = sim[v].df.select(F.lit(v).alias("var"), "node")
        out = part if out is None else out.unionByName(part)
    return out
