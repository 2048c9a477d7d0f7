"""Graphs, matching, validation, closures, generators and streams on small tables."""

import random

import pytest
from pyspark.sql import functions as F
from test_reason import random_rules

from graph_rules.functions.rules import parse_rule, parse_rules, rules_from_df
from graph_rules.functions.values import tag, tagged
from graph_rules.operators.canonical import canonical_host
from graph_rules.operators.components import connected_components
from graph_rules.operators.kernel import matches
from graph_rules.operators.matching import frontier_matches, match_pattern, neighborhood
from graph_rules.operators.reason import check_sat
from graph_rules.operators.simulation import simulation, simulation_df
from graph_rules.operators import validate
from graph_rules.operators.validate import is_model, most_violated, obeys, summary, violations, violations_all
from graph_rules.plans.planner import plan_pattern
from graph_rules.plans.schedule import rule_dependencies, rule_dependencies_df
from graph_rules.sources import generate
from graph_rules.sources.examples import SAT_CASES
from graph_rules.sources.graph import PropertyGraph, commerce_graph, document_graph, graph_from_triples, read_graph, write_graph


def as_graph(spark, host, attrs=None):
    nodes = spark.createDataFrame([(n, x, (attrs or {}).get(n, {})) for n, x in host.label.items()], "node_id bigint, label string, attrs map<string,string>")
    edges = spark.createDataFrame(sorted(host.edges), "src bigint, dst bigint, label string")
    return PropertyGraph(nodes, edges)


def test_join_and_frontier_matches_equal_backtracking(spark):
    rng = random.Random(21)
    done = 0
    while done < 4:
        rules = [r for r in random_rules(rng, 3) if r.connected()]
        host = canonical_host(rules).host() if rules else None
        if not rules or not host.edges:
            continue
        done += 1
        graph = as_graph(spark, host)
        many = {}
        for r in frontier_matches(graph, rules).collect():
            many.setdefault(r["rule_id"], []).append(tuple(r["binding"]))
        for r in rules:
            plan = plan_pattern(r.pattern)
            want = sorted(tuple(plan.binding(row)[v] for v in r.pattern.names) for row in matches(host, plan))
            assert sorted(tuple(x) for x in match_pattern(graph, r.pattern).collect()) == want
            assert sorted(many.get(r.rule_id, [])) == want


def test_absent_attributes_and_disconnected_patterns(spark):
    host = canonical_host([parse_rule("h: x:a, y:a, z:b, x-e->z | =>")]).host()
    ids = sorted(host.label)
    graph = as_graph(spark, host, {ids[0]: {"A": "i:1"}, ids[1]: {"A": "i:1", "B": "i:2"}})
    need = parse_rule("need: x:a | => x.B = x.B")
    pair = parse_rule("pair: x:a, y:a | x.A = y.A => x.B = y.B")
    false = parse_rule("false: x:a, z:b, x-e->z | => false")
    assert [r["x"] for r in violations(graph, need).collect()] == [ids[0]]
    assert violations(graph, pair).count() == 3 and violations(graph, false).count() == 1
    got = {r["rule_id"]: (r["n_matches"], r["n_violations"]) for r in summary(graph, [need, pair, false]).collect()}
    assert got == {"need": (2, 1), "pair": (4, 3), "false": (1, 1)}
    assert not obeys(graph, [need]) and not is_model(graph, [pair]) and most_violated(graph, [need, pair], 1).first()["rule_id"] == "pair"
    fine = parse_rule("fine: x:a | x.B = 2 => x.A = 1")
    absent = parse_rule("absent: x:nolabel | => x.A = 1")
    assert is_model(graph, [fine]) and not is_model(graph, [absent]) and is_model(graph, [absent], require_matches=False)
    assert violations_all(graph, [need, pair]).count() == 4
    plan = match_pattern(graph, pair.pattern, premise=pair.premise)._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in plan and "NestedLoop" not in plan


def test_models_of_satisfiable_sets_pass_on_tables(spark):
    rules, _ = SAT_CASES["pair_07_09"]
    model = check_sat(rules).model.renamed()
    assert is_model(model.to_property_graph(spark), rules)


def test_plans_of_large_graphs(spark, small_dir):
    graph = commerce_graph(spark, small_dir)
    plan = match_pattern(graph, parse_rule("p: c:customer, o:order, c-placed->o | =>").pattern, implied_labels=True)._jdf.queryExecution().executedPlan().toString()
    assert "lineitem" not in plan and "Cartesian" not in plan and "o_totalprice" not in plan


def test_components(spark):
    rng = random.Random(1)
    edges = [(rng.randint(0, 60), rng.randint(0, 60)) for _ in range(45)] + [(100, 100), (None, 3)] + [(200 + i, 201 + i) for i in range(40)]
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        if a is not None:
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    got = {r["node"]: r["root"] for r in connected_components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {x: find(x) for x in root}
    assert connected_components(spark.createDataFrame([], "a bigint, b bigint")).isEmpty()


def test_simulation_table_equals_local(spark):
    rng, host, rules = random.Random(2), None, []
    while not host or not host.edges:
        rules = [r for r in random_rules(rng, 3) if r.pattern.edges]
        host = canonical_host(rules).host() if rules else None
    graph = as_graph(spark, host)
    for dual in (False, True):
        want = {(v, n) for v, s in simulation(rules[0].pattern, host, dual).items() for n in s}
        assert {(r["var"], r["node"]) for r in simulation_df(graph, rules[0].pattern, dual).collect()} == want


def test_neighborhood_and_dependencies(spark):
    from graph_rules.functions.rules import rules_to_df

    rules, _ = SAT_CASES["ex4"]
    graph = as_graph(spark, canonical_host(rules).host())
    seeds = graph.nodes.where("node_id = 1")
    assert {r["node"] for r in neighborhood(graph, seeds, 1).collect()} == {0, 1} and neighborhood(graph, seeds, 2).count() == 4
    assert {tuple(r) for r in rule_dependencies_df(rules_to_df(spark, rules)).collect()} == rule_dependencies(rules)


def test_values(spark):
    assert (tag(1), tag("1"), tag(True), tag(None), tag(float("nan")), tag(2.5)) == ("i:1", "s:1", "b:true", None, None, "d:2.5")
    df = spark.sql("select 1 as i, '1' as s, 2.5D as d, true as b, cast('nan' as double) as n, cast(1.50 as decimal(5,2)) as c, cast(null as int) as z")
    row = df.select(*[tagged(F.col(f.name), f.dataType).alias(f.name) for f in df.schema]).first()
    assert row.asDict() == {"i": "i:1", "s": "s:1", "d": "d:2.5", "b": "b:true", "n": None, "c": "n:1.5", "z": None}


@pytest.mark.parametrize("fmt", ["parquet", "json", "orc", "csv"])
def test_graph_files(spark, tmp_path, fmt):
    host = canonical_host([parse_rule("h: x:a, y:b, x-e->y, y-f->x | =>")]).host()
    graph = as_graph(spark, host, {0: {"A": "i:1"}})
    write_graph(graph, str(tmp_path / "g"), fmt)
    back = read_graph(spark, str(tmp_path / "g"), fmt)
    assert sorted(map(tuple, back.edges.select("src", "dst", "label").collect())) == sorted(host.edges)
    assert {r["node_id"]: r["attrs"] for r in back.nodes.collect()}[0] == {"A": "i:1"}


def test_triples(spark):
    g = graph_from_triples(spark.createDataFrame([("a", "type", "t"), ("b", "type", "t"), ("a", "knows", "b"), ("a", "age", "3")], "s string, p string, o string"))
    assert g.edges.count() == 1 and sorted((r["label"], sorted(r["attrs"].items())) for r in g.nodes.collect()) == [("t", []), ("t", [("age", "s:3")])]


def test_generator_and_miner(spark, small_dir):
    graph = document_graph(spark, small_dir)
    mined = generate.mine_rules(graph, min_support=20)
    assert mined and all(obeys(graph, [r]) for r in mined[:4])
    profile = generate.graph_profile(commerce_graph(spark, small_dir))
    rules = generate.generate_rules(profile, 40, 5, 3, seed=2)
    assert all(len(r.pattern.vars) <= 5 and len(r.premise) <= 3 and 1 <= len(r.consequence) <= 3 or not r.consequence for r in rules)
    assert check_sat(rules).answer and not check_sat(generate.inject_rules(rules, profile, 5, 1, conflict=True)).answer
    from graph_rules.functions.rules import rules_from_df

    assert rules_from_df(generate.generate_rules_df(spark, profile, 40, 5, 3, seed=2).orderBy(F.expr("cast(substring(rule_id, 2) as int)"))) == rules


def test_stream_equals_batch(spark, small_dir, tmp_path):
    from graph_rules.streaming.events import read_events, windowed_violations

    events = spark.read.parquet(f"{small_dir}/events.parquet")
    (tmp_path / "in").mkdir()
    events.coalesce(1).write.mode("overwrite").parquet(str(tmp_path / "in"))
    batch = windowed_violations(events.withColumn("ts", F.col("ts").cast("timestamp")), "1 day", watermark=None)
    found = windowed_violations(read_events(spark, str(tmp_path / "in")), "1 day", watermark="1 hour")
    q = found.writeStream.format("memory").queryName("found").outputMode("append").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = {tuple(r) for r in spark.table("found").collect()}
    every = {tuple(r) for r in batch.collect()}
    last = max(r[0] for r in every)
    assert got <= every and every - got <= {r for r in every if r[0] >= last}  # the last window stays open


def test_rule_stream(spark, tmp_path):
    from graph_rules.functions.rules import rules_to_df
    from graph_rules.streaming.events import RuleStream

    for name, many in (("rules", 5000), ("more", 1)):
        state = RuleStream(spark, str(tmp_path / name), many)
        answers = []
        for i, r in enumerate(SAT_CASES["ex4"][0]):
            state.take(rules_to_df(spark, [r]), i)
            answers.append(state.verdict.answer)
        assert answers == [True, True, False]


def test_entry_points():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())


def test_simulation_goes_on_to_the_fixpoint(spark):
    from graph_rules.operators.simulation import simulation_df

    n = 12
    nodes = spark.createDataFrame([(i, "a", {}) for i in range(n)], "node_id bigint, label string, attrs map<string,string>")
    edges = spark.createDataFrame([(i, i + 1, "e") for i in range(n - 1)], "src bigint, dst bigint, label string")
    assert simulation_df(PropertyGraph(nodes, edges), parse_rule("p: x:a, x-e->x | =>").pattern).isEmpty()


def test_rule_sets_in_one_plan_agree_with_single_plans(spark, small_dir):
    g = commerce_graph(spark, small_dir)
    rules = parse_rules("""
    a: x:nation, y:region, z:region, x-in_region->y, x-in_region->z | => y.name = z.name
    b: x:customer, y:order, x-placed->y | y.status = F => y.priority = x.segment, x.name = x.name
    c: x:_, y:part, x-contains->y | y.size = 7 => y.brand = y.brand, false
    d: x:part, y:part | x.name = y.name, x.type = y.type => x.brand = y.brand
    e: x:region |  => x.name = x.name
    f: x:supplier | x.name = nobody => false
    """)
    both = lambda df: sorted((r["rule_id"], tuple(r["binding"])) for r in df.collect())
    assert both(validate.table_violations(g, rules)) == both(validate.violations_all(g, rules))
    one = {r["rule_id"]: tuple(r)[1:] for r in validate.summary(g, rules).collect()}
    assert {r["rule_id"]: tuple(r)[1:] for r in validate.table_summary(g, rules).collect()} == one
    for empty in (validate.violations_all(g, []), validate.summary(g, []), validate.table_violations(g, []), validate.table_summary(g, [])):
        assert empty.isEmpty()


def test_special_rules(spark, small_dir):
    from graph_rules.functions.rules import cfd_rule, egd_rule, fd_rule

    g = commerce_graph(spark, small_dir)
    parts = [r.asDict() for r in spark.read.parquet(f"{small_dir}/part.parquet").collect()]
    want = sum(a["p_name"] == b["p_name"] and a["p_type"] == b["p_type"] and a["p_brand"] != b["p_brand"] for a in parts for b in parts)
    assert validate.violations(g, fd_rule("fd", "part", ["name", "type"], ["brand"])).count() == want
    assert validate.violations(g, cfd_rule("cfd", "part", {"size": 7}, {"brand": "Brand#11"})).count() == sum(p["p_size"] == 7 and p["p_brand"] != "Brand#11" for p in parts)
    p = parse_rule("p: x:order, y:part, z:part, x-contains->y, x-contains->z | =>").pattern
    rule = egd_rule("egd", p, parse_rule("q: x:order, y:part, z:part | y.size = z.size =>").premise, ("y", "brand"), ("z", "brand"))
    assert str(rule).endswith("y.size = z.size => y.brand = z.brand") and validate.violations(g, rule, True).count() > 0


def test_texts_and_turns_have_ids_of_their_own(spark, tmp_path):
    from graph_rules.sources.graph import dialogue_graph, document_graph

    spark.createDataFrame([(0, 5000, "user", "a"), (0, 4096, "assistant", "b"), (1, 0, "user", "c")], "conv_id bigint, turn bigint, role string, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    g = dialogue_graph(spark, str(tmp_path))
    assert g.nodes_with("turn").select("node_id").distinct().count() == 3
    spark.createDataFrame([(i, t, "en", "s", 1) for i, t in enumerate(["x", "y", "x", None, ""])], "doc_id bigint, text string, lang string, source string, n_chars bigint").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    g = document_graph(spark, str(tmp_path))
    assert g.nodes_with("text").count() == 3 and g.edges_with("has_text").count() == 4


def test_miner_finds_rules_that_hold(spark, small_dir):
    from graph_rules.sources import generate
    from graph_rules.sources.graph import dialogue_graph

    g = dialogue_graph(spark, small_dir)
    mined = generate.mine_rules(g, 10)
    assert mined and validate.table_violations(g, mined).isEmpty()
    assert [r.rule_id for _, r in generate.hold_one_out(mined)] == [r.rule_id for r in mined]
    kept, found = validate.detect_minimized(g, [*mined, *generate.weakened(mined, 3)])
    assert len(kept) <= len(mined) and found.isEmpty()
    banded = generate.with_bands(g, {"turn": [2.0, 4.0]})
    assert {r["v"] for r in banded.nodes_with("turn").selectExpr("attrs['turn_band'] as v").distinct().collect()} <= {"i:0", "i:1", "i:2"}


def test_stream_rule_on_table_and_stream_agree(spark, small_dir, tmp_path):
    from graph_rules.sources.graph import activity_graph
    from graph_rules.streaming.events import late_rows, read_events, stream_violations

    rule = parse_rule("s: x:customer, y:event, z:event, x-did->y, x-did->z | y.type = signup, z.type = signup => y.value = z.value")
    spark.read.parquet(f"{small_dir}/events.parquet").write.parquet(str(tmp_path / "in"))
    users = activity_graph(spark, small_dir).nodes_with("customer")
    batch = spark.read.parquet(str(tmp_path / "in")).withColumn("ts", F.col("ts").cast("timestamp"))
    want = sorted(tuple(r)[:3] for r in stream_violations(batch, users, rule, "1 day").collect())
    found = stream_violations(read_events(spark, str(tmp_path / "in")), users, rule, "1 day", "400 days").select("x", "y", "z")
    query = found.writeStream.format("memory").queryName("broken").option("checkpointLocation", str(tmp_path / "cp")).outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    assert sorted(tuple(r) for r in spark.table("broken").collect()) == want and want and late_rows(query) == 0


def test_rule_files_and_views(spark, small_dir, tmp_path):
    from graph_rules.functions.sql import read_rules, register_rules, write_rules

    lines = "# rules\n\na: x:nation, y:region, x-in_region->y | => y.name = y.name\nb: x:region |  => false\n"
    (tmp_path / "rules.txt").write_text(lines)
    table = read_rules(spark, str(tmp_path / "rules.txt"))
    write_rules(table, str(tmp_path / "out"))
    rules = rules_from_df(read_rules(spark, str(tmp_path / "out"), "parquet").orderBy("rule_id"))
    assert rules == parse_rules(lines)
    register_rules(commerce_graph(spark, small_dir), rules)
    assert [tuple(r) for r in spark.sql("select rule_id, count(*) from rule_violations group by 1").collect()] == [("b", 5)]
    assert spark.sql("select * from pattern_matches where rule_id = 'a'").count() == 25


def test_summary_of_a_rule_table_writes_only_matches_that_go_on(spark, small_dir, monkeypatch):
    from graph_rules.operators import matching
    from graph_rules.queries import FUNCTIONAL_BRAND, LOCAL_SHIPPING

    written = []

    class Counted(matching.Staged):
        def __init__(self, df, name):
            super().__init__(df, name)
            written.append(sorted({r["rule_id"] for r in self.df.select("rule_id").distinct().collect()}))

    monkeypatch.setattr(matching, "Staged", Counted)
    graph, rules = commerce_graph(spark, small_dir), [FUNCTIONAL_BRAND, LOCAL_SHIPPING]
    got = {r["rule_id"]: r for r in validate.table_summary(graph, rules).collect()}
    assert got == {r["rule_id"]: r for r in summary(graph, rules).collect()}
    assert written == [["functional_brand", "local_shipping"], ["local_shipping"]]  # the fork ends with its second edge, the cycle with its third


def test_miner_counts_edges_by_kind_of_node(spark, small_dir, monkeypatch):
    written = {}

    class Counted(generate.Staged):
        def __init__(self, df, name):
            super().__init__(df, name)
            written[name] = self.df.count()

    monkeypatch.setattr(generate, "Staged", Counted)
    graph = commerce_graph(spark, small_dir)
    mined = generate.mine_rules(graph, min_support=5)
    assert obeys(graph, mined, first_only=False)
    assert written["fans"] <= graph.edges.count() and written["edge-kinds"] <= written["fans"] and written["node-kinds"] < graph.nodes.count()


WORKED_ON_CUSTOMERS = [
    "canonical_edges",  # F3
    "canonical_nodes",  # F4
    "chase_verdicts",  # F5
    "dependency_example",  # F6
    "free_classes",  # F7
    "hold_one_out_verdicts",  # F8
    "imp_parallel_verdicts",  # F9
    "imp_verdicts",  # F10
    "model_nodes",  # F12
    "sat_verdicts",  # F13
    "saturation_facts",  # F14
]


@pytest.mark.parametrize("name", WORKED_ON_CUSTOMERS)
def test_worked_rules_take_their_constants_from_customers(spark, tmp_path, name):
    from graph_rules.queries import queries

    spark.createDataFrame([(1, 5, 11.5), (2, 5, 11.9), (3, 0, 0.5), (4, None, 1.0)], "c_custkey bigint, c_nationkey bigint, c_acctbal double").write.parquet(f"{tmp_path}/customer.parquet")
    rows = [r.asDict() for r in queries()[name](spark, str(tmp_path)).collect()]
    if "p" in rows[0]:
        assert {(r["p"], r["q"], r["r"], r["n"]) for r in rows} == {(2, 2, 1, 2), (0, 0, 0, 1)}
    else:
        assert {r.get("host", r.get("case_id")).rsplit("_", 1)[1] for r in rows} == {"221", "000"}
    if name in ("sat_verdicts", "imp_verdicts"):
        case, want = {"sat_verdicts": ("ex2a", True), "imp_verdicts": ("bad_premise", False)}[name]  # p = q: the two constants no longer clash
        assert {r["verdict"] for r in rows if r["case_id"] == case} == {want}
