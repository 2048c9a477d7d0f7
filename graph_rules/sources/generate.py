"""Rule sets: graph profiles, a synthetic generator, noise injection and a miner of rules that hold exactly."""

from __future__ import annotations

import itertools
import json
import random
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ..functions.rules import RULE_SCHEMA, WILDCARD, Literal, Pattern, Rule, rule_from_dict, rule_to_dict, term
from ..plans.staging import Staged
from .graph import PropertyGraph


def edge_profile(graph: PropertyGraph) -> DataFrame:
    """(src_label, edge, dst_label, n); a count a part where the labels of both ends are known, else from the nodes."""
    if graph.typed_parts is not None:
        parts = [df.agg(F.count("*").alias("n")).select(F.lit(s).alias("src_label"), F.lit(e).alias("edge"), F.lit(d).alias("dst_label"), "n") for s, e, d, df in graph.typed_parts]
        return reduce(DataFrame.unionByName, parts).groupBy("src_label", "edge", "dst_label").agg(F.sum("n").alias("n")).where("n > 0")
    labels = graph.nodes.select("node_id", F.col("label").alias("node_label"))
    src, dst = labels.toDF("src", "src_label"), labels.toDF("dst", "dst_label")
    return graph.edges.withColumnRenamed("label", "edge").join(src, "src").join(dst, "dst").groupBy("src_label", "edge", "dst_label").agg(F.count("*").alias("n"))


def edge_profile_cube(graph: PropertyGraph) -> DataFrame:
    """The edge profile at all levels of detail; null stands for any."""
    return edge_profile(graph).cube("src_label", "edge", "dst_label").agg(F.sum("n").alias("n"))


def attr_profile(graph: PropertyGraph) -> DataFrame:
    """(label, attr, n_present, n_distinct)."""
    return graph.long_attributes().groupBy("label", "attr").agg(F.count("*").alias("n_present"), F.countDistinct("value").alias("n_distinct"))


def top_values(graph: PropertyGraph, k: int = 5) -> DataFrame:
    """(label, attr, value, n) of the ``k`` most frequent values; ties by value."""
    counts = graph.long_attributes().groupBy("label", "attr", "value").agg(F.count("*").alias("n"))
    return counts.withColumn("r", F.row_number().over(Window.partitionBy("label", "attr").orderBy(F.desc("n"), "value"))).where(F.col("r") <= k).drop("r")


@dataclass
class Profile:
    """Seeds of the generator: frequent edge types and active attributes with frequent values."""

    edges: list[tuple[str, str, str]]
    values: dict[str, dict[str, list[str]]]


def graph_profile(graph: PropertyGraph, max_edges: int = 50, k: int = 5, min_repeats: int = 2) -> Profile:
    edges = [(r["src_label"], r["edge"], r["dst_label"]) for r in edge_profile(graph).orderBy(F.desc("n"), "src_label", "edge", "dst_label").limit(max_edges).collect()]
    values: dict[str, dict[str, list[str]]] = {}
    for r in top_values(graph, k).where(F.col("n") >= min_repeats).orderBy("label", "attr", F.desc("n"), "value").collect():
        values.setdefault(r["label"], {}).setdefault(r["attr"], []).append(r["value"])
    return Profile(edges, values)


def generate_rule(profile: Profile, index: int, k: int, l: int, seed: int, consistent: bool = True, wildcards: float = 0.05) -> Rule:  # noqa: E741
    """Rule ``index``: a connected pattern of at most ``k`` nodes over frequent edge types, at most ``l`` literals a side.

    ``consistent`` lets consequences force only one value per attribute, so that no set of such rules can clash.
    """
    rng = random.Random(f"{seed}:{index}")
    s, e, d = rng.choice(profile.edges)
    nodes, edges = [s, d], [(0, 1, e)]
    size = rng.randint(min(2, k), k)
    while len(nodes) < size:
        at = rng.randrange(len(nodes))
        fits = [(x, True) for x in profile.edges if x[0] == nodes[at]] + [(x, False) for x in profile.edges if x[2] == nodes[at]]
        if not fits:
            break
        (a, label, b), forward = rng.choice(fits)
        nodes.append(b if forward else a)
        edges.append((at, len(nodes) - 1, label) if forward else (len(nodes) - 1, at, label))
    if k == 1:
        nodes, edges = nodes[:1], []
    names = [f"v{i}" for i in range(len(nodes))]
    labels = [WILDCARD if rng.random() < wildcards else x for x in nodes]
    known = [(i, a) for i, x in enumerate(nodes) for a in profile.values.get(x, {})]

    def literal(forced: bool) -> Literal | None:
        if not known:
            return None
        i, a = rng.choice(known)
        if rng.random() < 0.4:
            twins = [j for j, b in known if b == a and j != i]
            if twins:
                return term(names[i], a, names[rng.choice(twins)], a)
        pool = profile.values[nodes[i]][a]
        if forced and consistent:
            pool = sorted(v for per in profile.values.values() for v in per.get(a, []))[:1]
        return Literal("const", names[i], a, const=rng.choice(pool))

    premise = tuple(dict.fromkeys(x for x in (literal(False) for _ in range(rng.randint(0, l))) if x))
    consequence = tuple(dict.fromkeys(x for x in (literal(True) for _ in range(rng.randint(1, max(1, l)))) if x))
    return Rule(f"s{index}", Pattern(tuple(zip(names, labels, strict=True)), tuple(dict.fromkeys((names[a], names[b], x) for a, b, x in edges))), premise, consequence)


def generate_rules(profile: Profile, n: int, k: int, l: int, seed: int = 0, consistent: bool = True) -> list[Rule]:  # noqa: E741
    return [generate_rule(profile, i, k, l, seed, consistent) for i in range(n)]


def generate_rules_df(spark: SparkSession, profile: Profile, n: int, k: int, l: int, seed: int = 0, consistent: bool = True) -> DataFrame:  # noqa: E741
    """The same rules as a table, made in the tasks."""
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pd.DataFrame({"rule": [json.dumps(rule_to_dict(generate_rule(profile, int(i), k, l, seed, consistent))) for i in pdf["id"]]})

    return spark.range(n).mapInPandas(run, "rule string").select(F.from_json("rule", RULE_SCHEMA).alias("r")).select("r.*")


def inject_rules(rules: list[Rule], profile: Profile, n: int = 10, seed: int = 0, conflict: bool = False) -> list[Rule]:
    """At most ``n`` random rules added; with ``conflict``, two of them clash on every host that has the first edge type."""
    extra = [Rule(f"noise{i}", r.pattern, r.premise, r.consequence) for i in range(n - 2 * conflict) for r in [generate_rule(profile, i, 3, 2, seed + 991, consistent=not conflict)]]
    if conflict:
        s, e, d = profile.edges[0]
        p = Pattern((("x", s), ("y", d)), (("x", "y", e),))
        extra += [Rule("clash0", p, (), (Literal("const", "x", "planted", const="i:0"),)), Rule("clash1", p, (Literal("const", "x", "planted", const="i:0"),), (Literal("const", "x", "planted", const="i:1"),))]
    return [*rules, *extra]


def exact_dependencies(graph: PropertyGraph, labels: list[str], attrs: dict[str, list[str]], min_support: int) -> DataFrame:
    """(label, lhs, rhs, support): every value of ``lhs`` comes with one value of ``rhs``; support counts rows whose lhs value repeats."""
    parts = None
    for label in labels:
        wide = graph.nodes_with(label).select(*[F.element_at("attrs", F.lit(a)).alias(a) for a in attrs[label]])
        pairs = F.array(*[F.struct(F.lit(a).alias("lhs"), F.lit(b).alias("rhs"), F.col(a).alias("x"), F.col(b).alias("y")) for a, b in itertools.permutations(attrs[label], 2)])
        rows = wide.select(F.explode(pairs).alias("p")).select("p.*").where("x is not null")
        per = rows.groupBy("lhs", "rhs", "x").agg(F.count("*").alias("n"), F.count("y").alias("ny"), F.min("y").alias("lo"), F.max("y").alias("hi"))
        found = per.groupBy("lhs", "rhs").agg(F.bool_and((F.col("n") == F.col("ny")) & (F.col("lo") == F.col("hi"))).alias("holds"), F.sum(F.when(F.col("n") > 1, F.col("n")).otherwise(0)).alias("support"))
        found = found.where(F.col("holds") & (F.col("support") >= min_support)).select(F.lit(label).alias("label"), "lhs", "rhs", "support")
        parts = found if parts is None else parts.unionByName(found)
    return parts


def with_bands(graph: PropertyGraph, cuts: dict[str, list[float]]) -> PropertyGraph:
    """The graph with an attribute ``a_band`` beside each numeric attribute ``a`` of ``cuts``: the number of cut points at or below its value."""
    def band(attr: str, points: list[float]):
        value = F.try_element_at("attrs", F.lit(attr))
        number = F.regexp_extract(value, r"^[idn]:(.*)$", 1).try_cast("double")
        level = reduce(lambda a, x: a + (number >= x).cast("int"), points, F.lit(0))
        return F.struct(F.lit(f"{attr}_band").alias("key"), F.when(number.isNotNull(), F.concat(F.lit("i:"), level.cast("string"))).alias("value"))

    more = F.map_from_entries(F.filter(F.array(*[band(a, p) for a, p in cuts.items()]), lambda e: e["value"].isNotNull()))
    wide = lambda df: df.withColumn("attrs", F.map_concat("attrs", more))
    return PropertyGraph(wide(graph.nodes), graph.edges, graph.edge_parts, graph.node_parts and {k: wide(v) for k, v in graph.node_parts.items()}, graph.typed_parts)


def mine_rules(graph: PropertyGraph, min_support: int = 10, max_values: int = 20, max_k: int = 3) -> list[Rule]:
    """Rules that hold exactly on the graph with enough support, from grouped counts.

    One node: an attribute that all nodes of a label have, or with one value only; a value that always comes with one value of another attribute.  One edge: an attribute
    that all targets have; a value at one end that forces a value at the other; two attributes that are equal across the edge.  Two
    edges: forks on which an attribute is functional.  Values of attributes with more than ``max_values`` values are not used as constants, so the collected
    counts are bounded by the schema.
    """
    present = [r.asDict() for r in graph.long_attributes().groupBy("label", "attr").agg(
        F.count("*").alias("n_present"), F.countDistinct("value").alias("n_distinct"), F.min("value").alias("lo")).orderBy("label", "attr").collect()]  # at most one row an attribute of a label
    sizes = {r["label"]: r["size"] for r in graph.nodes.groupBy("label").agg(F.count("*").alias("size")).collect()}
    few: dict[str, list[str]] = {}
    for r in present:
        if 0 < r["n_distinct"] <= max_values:
            few.setdefault(r["label"], []).append(r["attr"])
    out: list[Rule] = []

    def add(pattern: Pattern, premise: tuple[Literal, ...], consequence: tuple[Literal, ...]) -> None:
        out.append(Rule(f"m{len(out)}", pattern, premise, consequence))

    constant = lambda v, a, x: Literal("const", v, a, const=x)
    for r in present:
        if r["n_present"] == sizes[r["label"]] >= min_support:
            p = Pattern((("x", r["label"]),))
            add(p, (), (term("x", r["attr"], "x", r["attr"]),) if r["n_distinct"] > 1 else (constant("x", r["attr"], r["lo"]),))
    # nodes of one kind have a label, the values of attributes with few values and the names of all attributes in common; all that follows counts kinds
    listed = reduce(lambda a, x: a.when(F.col("label") == x[0], F.array(*map(F.lit, x[1]))), few.items(), F.when(F.lit(False), F.array().cast("array<string>")))
    alike = graph.nodes.withColumn("listed", listed).select(
        "node_id", "label", F.array_sort(F.map_entries(F.map_filter("attrs", lambda k, _: F.coalesce(F.array_contains("listed", k), F.lit(False))))).alias("held"), F.array_sort(F.map_keys("attrs")).alias("names"))
    kinds = Staged(alike.groupBy("label", "held", "names").agg(F.count("*").alias("n")).withColumn("kind", F.monotonically_increasing_id()), "node-kinds")
    left = kinds.df.select("kind", "label", "n", F.explode("held").alias("h")).select("kind", "label", "n", F.col("h.key").alias("a"), F.col("h.value").alias("x"))
    total = left.groupBy("label", "a", "x").agg(F.sum("n").alias("n"))
    right = left.select("kind", F.col("a").alias("b"), F.col("x").alias("y"))
    pairs = left.join(right, "kind").where("a <> b").groupBy("label", "a", "x", "b").agg(F.sum("n").alias("m"), F.min("y").alias("lo"), F.max("y").alias("hi"))
    exact = pairs.where("lo = hi").join(total, ["label", "a", "x"]).where((F.col("m") == F.col("n")) & (F.col("n") >= min_support))
    for r in exact.orderBy("label", "a", "x", "b").collect():
        add(Pattern((("x", r["label"]),)), (constant("x", r["a"], r["x"]),), (constant("x", r["b"], r["lo"]),))
    if max_k >= 2:
        both = lambda r: Pattern((("x", r["sl"]), ("y", r["dl"])), (("x", "y", r["e"]),))
        kind_of = alike.join(kinds.df.select("kind", "label", "held", "names"), ["label", "held", "names"]).select("node_id", "kind")
        ends = graph.edges.withColumnRenamed("label", "e").join(kind_of.toDF("dst", "dk"), "dst").select("src", "e", "dk")
        fans = Staged(ends.repartition("src").groupBy("src", "e", "dk").agg(F.count("*").alias("n")).join(kind_of.toDF("src", "sk"), "src"), "fans")  # edges of a source by kind of target
        of = kinds.df.select("kind", "label", "held", "names")
        starts, targets = of.toDF("sk", "sl", "s_held", "s_names"), of.toDF("dk", "dl", "d_held", "d_names")
        joined = Staged(fans.df.groupBy("e", "sk", "dk").agg(F.sum("n").alias("n")).join(starts, "sk").join(targets, "dk"), "edge-kinds")
        s = joined.df.select("sl", "e", "dl", "dk", "d_held", "n", F.explode("s_held").alias("s")).select("sl", "e", "dl", "d_held", F.col("n").alias("c"), F.col("s.key").alias("a"), F.col("s.value").alias("x"))
        met = s.select("*", F.explode("d_held").alias("d")).select("sl", "e", "dl", "a", "x", "c", F.col("d.key").alias("b"), F.col("d.value").alias("y"))
        typed = joined.df.groupBy("sl", "e", "dl").agg(F.sum("n").alias("n"))
        has = joined.df.select("sl", "e", "dl", "n", F.explode("d_names").alias("b")).groupBy("sl", "e", "dl", "b").agg(F.sum("n").alias("m")).join(typed, ["sl", "e", "dl"])
        for r in has.where((F.col("m") == F.col("n")) & (F.col("n") >= min_support)).orderBy("sl", "e", "dl", "b").collect():
            add(both(r), (), (term("y", r["b"], "y", r["b"]),))
        n = s.groupBy("sl", "e", "dl", "a", "x").agg(F.sum("c").alias("n"))
        seen = met.groupBy("sl", "e", "dl", "a", "x", "b").agg(F.sum("c").alias("m"), F.min("y").alias("lo"), F.max("y").alias("hi"))
        for r in seen.where("lo = hi").join(n, ["sl", "e", "dl", "a", "x"]).where((F.col("m") == F.col("n")) & (F.col("n") >= min_support)).orderBy("sl", "e", "dl", "a", "x", "b").collect():
            add(both(r), (constant("x", r["a"], r["x"]),), (constant("y", r["b"], r["lo"]),))
        equal = met.where(F.col("x") == F.col("y")).groupBy("sl", "e", "dl", "a", "b").agg(F.sum("c").alias("m")).join(typed, ["sl", "e", "dl"])
        for r in equal.where((F.col("m") == F.col("n")) & (F.col("n") >= min_support)).orderBy("sl", "e", "dl", "a", "b").collect():
            add(both(r), (), (term("x", r["a"], "y", r["b"]),))
        if max_k >= 3:
            # all counts of a source are made where its rows are
            near = fans.df.repartition("src").join(starts.select("sk", "sl"), "sk").join(targets.select("dk", "dl", "d_held"), "dk")
            valued = near.select("src", "sl", "e", "dl", "n", F.explode("d_held").alias("d")).groupBy("src", "sl", "e", "dl", F.col("d.key").alias("b"), F.col("d.value").alias("y")).agg(F.sum("n").alias("m"))
            per = valued.groupBy("src", "sl", "e", "dl", "b").agg(F.count("*").alias("k"), F.sum("m").alias("m"))
            degree = near.groupBy("src", "e", "dl").agg(F.sum("n").alias("n"))
            forks = per.join(degree, ["src", "e", "dl"]).groupBy("sl", "e", "dl", "b").agg(
                F.bool_and((F.col("k") == 1) & (F.col("m") == F.col("n"))).alias("ok"), F.sum(F.when(F.col("n") > 1, F.col("n")).otherwise(0)).alias("support"))
            for r in forks.where(F.col("ok") & (F.col("support") >= min_support)).orderBy("sl", "e", "dl", "b").collect():
                add(Pattern((("x", r["sl"]), ("y", r["dl"]), ("z", r["dl"])), (("x", "y", r["e"]), ("x", "z", r["e"]))), (), (term("y", r["b"], "z", r["b"]),))
        for t in (fans, joined):
            t.drop()
    kinds.drop()
    return out


def hold_one_out(rules: list[Rule], n: int | None = None, seed: int = 0) -> list[tuple[list[Rule], Rule]]:
    """(the others, a rule) for ``n`` rules drawn without repetition, all of them if ``n`` is none."""
    chosen = rules if n is None else random.Random(seed).sample(rules, min(n, len(rules)))
    return [([x for x in rules if x.rule_id != r.rule_id], r) for r in chosen]


def weakened(rules: list[Rule], n: int, seed: int = 0) -> list[Rule]:
    """Rules that follow from ``rules`` by construction: one more premise, or one consequence less."""
    rng, out = random.Random(seed), []
    for i in range(n):
        r = rng.choice(rules)
        extra = Literal("const", r.pattern.names[0], "extra", const="i:1")
        consequence = r.consequence if len(r.consequence) < 2 or rng.random() < 0.5 else r.consequence[:-1]
        out.append(Rule(f"w{i}", r.pattern, (*r.premise, extra), consequence))
    return out


__all__ = ["Profile", "graph_profile", "generate_rule", "generate_rules", "generate_rules_df", "inject_rules", "mine_rules", "exact_dependencies", "weakened", "hold_one_out", "with_bands", "rule_from_dict"]
