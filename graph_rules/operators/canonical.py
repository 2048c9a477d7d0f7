"""Canonical hosts: the disjoint union of patterns, or one rule's pattern with its premise as start classes; populations and models."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..functions.rules import FALSE, WILDCARD, Literal, Rule, rule_set_size
from .kernel import Classes, Host

SHIFT = 16  # a node id is (host ordinal << SHIFT) | variable ordinal


def node_id(host: int, var: int) -> int:
    return (host << SHIFT) | var


@dataclass
class HostGraph:
    """Nodes (id, label) and edges (src, dst, label) with the rule each node came from."""

    nodes: list[tuple[int, str]]
    edges: list[tuple[int, int, str]]
    owner: dict[int, str]

    def host(self) -> Host:
        return Host(self.nodes, self.edges)

    def names(self) -> dict[int, str]:
        return {n: f"{self.owner[n]}#{n & ((1 << SHIFT) - 1)}" for n, _ in self.nodes}


def rule_host(rule: Rule, ordinal: int = 0) -> tuple[HostGraph, dict[str, int]]:
    """The pattern of one rule as a graph, and the identity match."""
    at = {v: node_id(ordinal, i) for i, v in enumerate(rule.pattern.names)}
    return HostGraph([(at[v], label) for v, label in rule.pattern.vars], [(at[s], at[d], label) for s, d, label in rule.pattern.edges],
                     {n: rule.rule_id for n in at.values()}), at


def canonical_host(rules: list[Rule]) -> HostGraph:
    """Disjoint union of all patterns; a wildcard stays as an ordinary label."""
    parts = [rule_host(r, i)[0] for i, r in enumerate(rules)]
    return HostGraph([n for p in parts for n in p.nodes], [e for p in parts for e in p.edges], {k: v for p in parts for k, v in p.owner.items()})


def canonical_graph(rules_df: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Node and edge tables of the canonical graph, from a rule table of any size: hosts are named by their rule, nodes by (host, var)."""
    nodes = rules_df.select(F.col("rule_id").alias("host"), F.posexplode("pattern.vars").alias("pos", "v")).select(
        "host", F.col("pos").cast("bigint").alias("pos"), F.col("v.var").alias("var"), F.col("v.label").alias("label"))
    edges = rules_df.select(F.col("rule_id").alias("host"), F.explode("pattern.edges").alias("e")).select(
        "host", F.col("e.src_var").alias("src_var"), F.col("e.dst_var").alias("dst_var"), F.col("e.label").alias("label"))
    return nodes, edges


@dataclass
class Model:
    """A population of a host: the topology, and attributes by (node, attr)."""

    graph: HostGraph
    attrs: dict[tuple[int, str], str]

    def size(self) -> int:
        return len(self.graph.nodes) + len(self.graph.edges) + len(self.attrs)

    def renamed(self, label: str = "fresh") -> Model:
        """Wildcard node labels replaced by a label outside the rules; it matches the same patterns."""
        g = HostGraph([(n, label if x == WILDCARD else x) for n, x in self.graph.nodes], [(s, d, label if x == WILDCARD else x) for s, d, x in self.graph.edges], self.graph.owner)
        return Model(g, self.attrs)

    def to_property_graph(self, spark: SparkSession):
        from ..sources.graph import PropertyGraph

        attrs: dict[int, dict[str, str]] = {}
        for (n, a), v in self.attrs.items():
            attrs.setdefault(n, {})[a] = v
        nodes = spark.createDataFrame([(n, label, attrs.get(n, {})) for n, label in self.graph.nodes], "node_id bigint, label string, attrs map<string,string>")
        edges = spark.createDataFrame(self.graph.edges, "src bigint, dst bigint, label string")
        return PropertyGraph(nodes, edges)


def populate(graph: HostGraph, classes: Classes) -> Model:
    """Every class gets its constant, or one fresh constant; terms outside all classes stay absent."""
    attrs = {}
    for k, (_, (terms, const)) in enumerate(sorted(classes.groups().items(), key=lambda x: repr(x[0]))):
        for t in terms:
            attrs[t] = const if const is not None else f"fresh:{k}"
    return Model(graph, attrs)


def host_terms(rules: list[Rule]) -> int:
    """Attributes of a host: at most each attribute that a literal names at each node of a pattern."""
    attributes = {a for r in rules for x in (*r.premise, *r.consequence) for a in x.attrs()}
    return len(attributes) * sum(len(r.pattern.vars) for r in rules)


def is_bounded(model: Model, rules: list[Rule], phi: Rule | None = None, factor: int = 2) -> bool:
    """Small-model bound, with the attribute names as the constant of the theorem: topology no larger than the rules, and values only of attributes that the rules name,
    each a constant of the rules or a fresh one a class."""
    every = [*rules, *([phi] if phi else [])]
    named = {a for r in every for x in (*r.premise, *r.consequence) for a in x.attrs()}
    known = {x.const for r in every for x in (*r.premise, *r.consequence) if x.const is not None}
    fresh = {v for v in model.attrs.values() if v.startswith("fresh:")}
    return (len(model.graph.nodes) + len(model.graph.edges) <= factor * rule_set_size(every) and len(model.attrs) <= host_terms(every)
            and {a for _, a in model.attrs} <= named and set(model.attrs.values()) <= known | fresh)


def holds(model: Model, literal: Literal, binding: dict[str, int]) -> bool:
    if literal == FALSE:
        return False
    left = model.attrs.get((binding[literal.lvar], literal.lattr))
    right = literal.const if literal.kind == "const" else model.attrs.get((binding[literal.rvar], literal.rattr))
    return left is not None and right is not None and left == right
