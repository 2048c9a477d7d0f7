"""Checking rules on data graphs: violations, obedience and the model test."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, functions as F

from ..functions.rules import Rule
from ..sources.graph import PropertyGraph
from .matching import holds, judged_frontier, match_pattern


def _all(literals) -> Column:
    return reduce(lambda a, b: a & b, map(holds, literals), F.lit(True))


def applicable(graph: PropertyGraph, rule: Rule, implied_labels: bool = False) -> DataFrame:
    """Matches whose premise holds, with ``ok``: whether the consequence does."""
    also = tuple(x for x in rule.consequence if x.kind != "false")
    found = match_pattern(graph, rule.pattern, premise=rule.premise, also=also, implied_labels=implied_labels)
    return found.select(*rule.pattern.names, _all(rule.consequence).alias("ok"))


def violations(graph: PropertyGraph, rule: Rule, implied_labels: bool = False) -> DataFrame:
    """Matches that satisfy the premise but not the consequence; an absent attribute is not equal to anything."""
    return applicable(graph, rule, implied_labels).where("not ok").drop("ok")


def judged_matches(graph: PropertyGraph, rules: list[Rule]) -> DataFrame:
    """(rule_id, binding, ok) of the applicable matches of many rules: connected ones run together in one plan, rules as rows; the others a plan each."""
    joined = [r for r in rules if r.connected()]
    parts = [judged_frontier(graph, joined)]
    parts += [applicable(graph, r).select(F.lit(r.rule_id).alias("rule_id"), F.array(*r.pattern.names).alias("binding"), "ok") for r in rules if not r.connected()]
    return reduce(DataFrame.unionByName, parts)


def table_violations(graph: PropertyGraph, rules: list[Rule]) -> DataFrame:
    """(rule_id, binding) over a rule set of any number of rules; without rules, no rows."""
    return judged_matches(graph, rules).where("not ok").select("rule_id", "binding")


def table_summary(graph: PropertyGraph, rules: list[Rule]) -> DataFrame:
    """``summary`` over a rule set of any number of rules; a rule without matches has counts 0."""
    counts = judged_matches(graph, rules).groupBy("rule_id").agg(F.count("*").alias("n_matches"), F.count_if(~F.col("ok")).alias("n_violations"))
    named = graph.spark.createDataFrame([(r.rule_id,) for r in rules], "rule_id string")
    zero = lambda c: F.coalesce(c, F.lit(0).cast("bigint")).alias(c)
    return named.join(counts, "rule_id", "left").select("rule_id", zero("n_matches"), zero("n_violations")).withColumn("ok", F.col("n_violations") == 0)


def violations_all(graph: PropertyGraph, rules: list[Rule], implied_labels: bool = False) -> DataFrame:
    """(rule_id, binding) over several rules, a plan each; ``table_violations`` runs many rules in one plan."""
    parts = [violations(graph, r, implied_labels).select(F.lit(r.rule_id).alias("rule_id"), F.array(*r.pattern.names).alias("binding")) for r in rules]
    return reduce(DataFrame.unionByName, parts) if parts else graph.spark.createDataFrame([], "rule_id string, binding array<bigint>")


def summary(graph: PropertyGraph, rules: list[Rule], implied_labels: bool = False) -> DataFrame:
    """(rule_id, n_matches, n_violations, ok): applicable matches and violations of each rule."""
    parts = [applicable(graph, r, implied_labels).agg(F.count("*").alias("n_matches"), F.count_if(~F.col("ok")).alias("n_violations")).select(
        F.lit(r.rule_id).alias("rule_id"), "n_matches", "n_violations", (F.col("n_violations") == 0).alias("ok")) for r in rules]
    return reduce(DataFrame.unionByName, parts) if parts else graph.spark.createDataFrame([], "rule_id string, n_matches bigint, n_violations bigint, ok boolean")


def obeys_by_rule(graph: PropertyGraph, rules: list[Rule]) -> DataFrame:
    """(rule_id, ok) of every rule."""
    return table_summary(graph, rules).select("rule_id", "ok")


def obeys(graph: PropertyGraph, rules: list[Rule], first_only: bool = True, implied_labels: bool = False) -> bool:
    """Whether the graph obeys all rules; with ``first_only`` the search ends at the first violation."""
    if first_only:
        return all(violations(graph, r, implied_labels).isEmpty() for r in rules)
    return summary(graph, rules, implied_labels).where("not ok").isEmpty()


def detect_minimized(graph: PropertyGraph, rules: list[Rule]) -> tuple[list[Rule], DataFrame]:
    """The rules without redundant ones, and their violations: a graph violates them if and only if it violates ``rules``."""
    from .reason import minimize

    kept = minimize(rules)
    return kept, table_violations(graph, kept)


def is_model(graph: PropertyGraph, rules: list[Rule], require_matches: bool = True, implied_labels: bool = False) -> bool:
    """Whether the graph is not empty, obeys the rules and (by default) matches every pattern."""
    if graph.nodes.isEmpty() or not obeys(graph, rules, True, implied_labels):
        return False
    return not require_matches or all(not match_pattern(graph, r.pattern, implied_labels=implied_labels).isEmpty() for r in rules)


def most_violated(graph: PropertyGraph, rules: list[Rule], k: int) -> DataFrame:
    return summary(graph, rules).orderBy(F.desc("n_violations"), "rule_id").limit(k)


def write_violations(found: DataFrame, path: str) -> None:
    found.write.partitionBy("rule_id").parquet(path)
