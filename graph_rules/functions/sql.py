"""SQL surface: table functions over units."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.functions import udtf

from ..sources.graph import PropertyGraph
from .rules import RULE_SCHEMA, Rule


class _ExpandUnit:
    """Matches of a rule's pattern in a host that extend a partial match, and leftovers beyond a step budget."""

    def eval(self, rule: str, host: str, binding: list[int], steps: int) -> Iterator[tuple[str, list[int]]]:
        import json

        from graph_rules.functions.rules import parse_rule
        from graph_rules.operators.kernel import Budget, Host, matches
        from graph_rules.plans.planner import plan_pattern
        from graph_rules.plans.schedule import label_counts

        spec = json.loads(host)
        graph = Host([tuple(n) for n in spec["nodes"]], [tuple(e) for e in spec["edges"]])
        rest: list[tuple[int, ...]] = []
        for row in matches(graph, plan_pattern(parse_rule(rule).pattern, label_counts(graph)), tuple(binding or ()), budget=Budget(None, steps), leftovers=rest):
            yield "match", list(row)
        for row in rest:
            yield "leftover", list(row)


expand_unit = udtf(_ExpandUnit, returnType="kind string, binding array<bigint>")


def register(spark: SparkSession) -> None:
    """Makes ``expand_unit(rule, host, binding, steps)`` callable from SQL."""
    spark.udtf.register("expand_unit", expand_unit)


def register_rules(graph: PropertyGraph, rules: list[Rule]) -> None:
    """Views over a graph and rules: g_nodes, g_edges, g_attributes, rule_violations(rule_id, binding), pattern_matches(rule_id, binding)."""
    from ..operators.matching import frontier_matches
    from ..operators.validate import table_violations

    graph.views()
    table_violations(graph, rules).createOrReplaceTempView("rule_violations")
    frontier_matches(graph, [r for r in rules if r.connected()]).createOrReplaceTempView("pattern_matches")


def read_rules(spark: SparkSession, path: str, fmt: str = "text") -> DataFrame:
    """A rule table from files of the text form, or of JSON or Parquet rows."""
    if fmt == "text":
        lines = spark.read.text(path).where("value not rlike '^\\\\s*(#|$)'")

        def parse(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            import json

            from graph_rules.functions.rules import parse_rule, rule_to_dict

            for pdf in batches:
                yield pd.DataFrame({"rule": [json.dumps(rule_to_dict(parse_rule(x.split("#")[0]))) for x in pdf["value"]]})

        return lines.mapInPandas(parse, "rule string").select(F.from_json("rule", RULE_SCHEMA).alias("r")).select("r.*")
    return spark.read.schema(RULE_SCHEMA).format(fmt).load(path)


def write_rules(rules: DataFrame, path: str, fmt: str = "parquet") -> None:
    """A rule table as files."""
    rules.select(*[f.name for f in RULE_SCHEMA.fields]).write.format(fmt).save(path)
