"""Parallel reasoners give the verdicts of the sequential ones, in every mode and ablation."""

import random

import pytest
from test_reason import random_rules

from graph_rules.functions.rules import Rule, desugar, parse_rules, rules_from_df, rules_to_df
from graph_rules.operators.canonical import rule_host
from graph_rules.operators.kernel import Budget, Conflict, Saturator, matches
from graph_rules.operators.reason import check_implied, check_sat, model_obeys, saturate
from graph_rules.plans.engine import check_implied_many, check_implied_parallel, check_sat_parallel, saturate_rule_table, signature_pairs
from graph_rules.plans.planner import plan_pattern
from graph_rules.sources.examples import IMP_CASES, SAT_CASES, skewed_rules

OPTIONS = [dict(model=True), dict(mode="replicated", workers=2, model=True), dict(mode="replicated", pipelined=False, ordered=False, workers=3),
           dict(mode="replicated", share=True, simulate=False, workers=2), dict(mode="replicated", budget=Budget(None, 6), workers=2), dict(mode="replicated", budget=Budget(None, 6), workers=2, share=True)]


@pytest.mark.parametrize("case", ["ex2a", "ex4", "existence", "pair_07_09"])
def test_sat(spark, case):
    rules, expected = SAT_CASES[case]
    for o in OPTIONS:
        got = check_sat_parallel(spark, rules, **o)
        assert got.answer is expected, (case, o)
        assert (got.model is not None) is (expected and bool(o.get("model")))
        if got.model is not None:
            assert model_obeys(got.model, [desugar(r) for r in rules])


@pytest.mark.parametrize("case", ["imp_13", "imp_14_g12", "bad_premise"])
def test_implied(spark, case):
    rules, phi, expected = IMP_CASES[case]
    for o in OPTIONS[1:4:2]:
        assert check_implied_parallel(spark, rules, phi, **o).answer is expected


def test_many_implications(spark):
    rules = IMP_CASES["imp_13"][0]
    phis = [Rule(f"phi_{k}", p.pattern, p.premise, p.consequence) for k, (_, p, _) in IMP_CASES.items()]
    got = check_implied_many(spark, rules, phis)
    assert {k: v.answer for k, v in got.items()} == {p.rule_id: check_implied(rules, p).answer for p in phis}


def test_random_sets(spark):
    rng = random.Random(3)
    for i in range(4):
        rules = random_rules(rng)
        assert check_sat_parallel(spark, rules, **OPTIONS[i + 1]).answer is check_sat(rules).answer


def test_splitting_is_counted(spark):
    rules = skewed_rules(5)
    split = check_sat_parallel(spark, rules, mode="replicated", budget=Budget(None, 60), workers=2)
    whole = check_sat_parallel(spark, rules, mode="replicated", splitting=False, workers=2)
    assert split.answer is whole.answer is True
    # both end with a wave in which the facts of all tasks meet, so leftovers show in the units and not in the waves
    assert split.stats.splits > 0 and split.stats.units > whole.stats.units and whole.stats.splits == 0 and split.stats.matches == whole.stats.matches


def test_rule_table(spark):
    rules = [r for k in ("ex4", "ex2b") for r in SAT_CASES[k][0]]
    rules = list({r.rule_id: r for r in rules}.values())
    df = rules_to_df(spark, rules)
    assert [r.rule_id for r in rules_from_df(df)] == [r.rule_id for r in rules]
    got = {r["host"]: r["satisfiable"] for r in saturate_rule_table(df).collect()}
    assert set(got) == {r.rule_id for r in rules} and not all(got.values())


def test_rule_table_joins_disconnected_rules(spark):
    rules = parse_rules("""
    r1: x:a, z:c, x-e->z | => x.A = 1
    r2: x:a, y:b | x.A = 1 => y.B = 2
    r3: y:b, w:d, y-f->w | => y.B = 3
    """)
    for some in (rules, rules[:2], rules[1:]):
        want = check_sat(some).answer
        for chunk in (1, 256):
            assert {r["host"]: r["satisfiable"] for r in saturate_rule_table(rules_to_df(spark, some), chunk).collect()} == {r.rule_id: want for r in some}
    assert check_sat_parallel(spark, rules).answer is False


def test_rule_table_in_chunks(spark):
    rng = random.Random(21)
    for _ in range(2):
        rules = [r for r in random_rules(rng) if r.connected()]
        want = {r.rule_id: True for r in rules}
        for i, r in enumerate(rules):
            graph, s = rule_host(desugar(r), i)[0], Saturator()
            try:
                saturate(graph.host(), [desugar(x) for x in rules], s)
            except Conflict:
                want[r.rule_id] = False
        assert {r["host"]: r["satisfiable"] for r in saturate_rule_table(rules_to_df(spark, rules), 1).collect()} == want


def test_pairs_need_no_product(spark):
    rules = parse_rules("""
    a: x:a, y:b, x-e->y | =>
    b: x:_, y:b, x-e->y | =>
    c: x:c | =>
    d: x:_ | =>
    e: x:_, y:_, x-_->y | =>
    """)
    got = {(r["rule_id"], r["host"]) for r in signature_pairs(rules_to_df(spark, rules)).collect()}
    may = {(r.rule_id, h.rule_id) for r in rules for h in rules if any(True for _ in matches(rule_host(h)[0].host(), plan_pattern(r.pattern)))}
    assert may <= got and not {("a", "c"), ("c", "a"), ("a", "e"), ("e", "c"), ("a", "b")} & got


def test_early_stop_and_fit(spark):
    from graph_rules.experiments import scalability_fit

    rules = [*skewed_rules(3), *SAT_CASES["ex2b"][0]]
    assert check_sat_parallel(spark, rules, workers=2).answer is False
    c, worst = scalability_fit([(1, 10.0), (2, 5.0), (4, 2.5)], 10.0)
    assert abs(c - 1) < 1e-9 and abs(worst - 1) < 1e-9


def test_minimize(spark):
    from graph_rules.plans.engine import minimize_parallel
    from graph_rules.sources.examples import WORKED

    sigma = [WORKED[k] for k in ("g11", "g12", "g13", "g14")]
    assert {r.rule_id for r in minimize_parallel(spark, sigma)} == {"g11", "g12"}


def test_expand_unit(spark):
    from graph_rules.functions.sql import register

    register(spark)
    rule = "w: x:a, y:b, x-e->y | =>"
    host = '{"nodes": [[1, "a"], [2, "b"], [3, "b"]], "edges": [[1, 2, "e"], [1, 3, "e"]]}'
    call = lambda steps: spark.sql(f"select * from expand_unit('{rule}', '{host}', array(1L), {steps})").collect()
    assert sorted((r["kind"], tuple(r["binding"])) for r in call(100)) == [("match", (1, 2)), ("match", (1, 3))]
    assert sorted((r["kind"], tuple(r["binding"])) for r in call(0)) == [("leftover", (1, 3)), ("match", (1, 2))]
