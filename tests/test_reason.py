"""Worked examples, random tiny rule sets against exhaustive search, and properties of the reasoners."""

import random

import pytest

from graph_rules.functions.rules import FALSE, Pattern, Rule, canonical_code, const, desugar, is_trivial, parse_rule, parse_rules, rule_from_dict, rule_to_dict, term
from graph_rules.operators.canonical import canonical_host, is_bounded
from graph_rules.operators.chase import chase_implied, chase_sat
from graph_rules.operators.kernel import Budget, Host, matches
from graph_rules.operators.oracle import brute_force_implied, brute_force_sat
from graph_rules.operators.reason import check_implied, check_sat, diagnose, equivalent, minimize, model_obeys, replay, unsat_pairs
from graph_rules.plans.planner import choose_pivot, plan_pattern, radius
from graph_rules.plans.schedule import dependency_graph, label_counts, make_units, rank_units
from graph_rules.sources.examples import IMP_CASES, SAT_CASES, WORKED, coloring_rules, skewed_rules

VARIANTS = [dict(order=o, eager=e, share=s) for o in ("dependency", "given", "random", "premise_free_first") for e in (True, False) for s in (True, False)]


@pytest.mark.parametrize("case", SAT_CASES)
def test_sat_cases(case):
    rules, expected = SAT_CASES[case]
    for v in VARIANTS:
        got = check_sat(rules, **v)
        assert got.answer is expected
        if expected:
            assert model_obeys(got.model, [desugar(r) for r in rules]) and is_bounded(got.model, rules)
        else:
            assert replay(got, rules)
    assert chase_sat(rules).answer is expected


@pytest.mark.parametrize("case", IMP_CASES)
def test_implication_cases(case):
    rules, phi, expected = IMP_CASES[case]
    for v in VARIANTS:
        got = check_implied(rules, phi, **v)
        assert got.answer is expected
        if expected:
            assert replay(got, rules, phi)
        else:
            assert model_obeys(got.model, rules, require_matches=False) and not model_obeys(got.model, [phi], require_matches=False)
    assert chase_implied(rules, phi).answer is expected


def test_reasons():
    assert check_implied(*IMP_CASES["imp_13"][:2]).reason == "derived"
    assert check_implied(*IMP_CASES["imp_14"][:2]).reason == "conflict"
    assert check_implied(*IMP_CASES["bad_premise"][:2]).reason == "start_conflict"
    assert check_implied([], Rule("t", WORKED["g11"].pattern, (const("x", "A", 1),), (const("x", "A", 1),))).reason == "start_derived"


def random_rules(rng, n_max=4, k=3, attrs=("A", "B"), prefix="q"):
    out = []
    for i in range(rng.randint(1, n_max)):
        names = [f"v{j}" for j in range(rng.randint(1, k))]
        edges = {(rng.choice(names), rng.choice(names), "e") for _ in range(rng.randint(0, len(names)))}

        def lit():
            if rng.random() < 0.6:
                return const(rng.choice(names), rng.choice(attrs), rng.randint(0, 1))
            return term(rng.choice(names), rng.choice(attrs), rng.choice(names), rng.choice(attrs))

        consequence = tuple(lit() for _ in range(rng.randint(1, 2)))
        if rng.random() < 0.05:
            consequence = (FALSE,)
        out.append(Rule(f"{prefix}{i}", Pattern(tuple((v, rng.choice("ab_")) for v in names), tuple(sorted(edges))), tuple(lit() for _ in range(rng.randint(0, 2))), consequence))
    return out


def test_random_sets_agree():
    rng, unsat = random.Random(7), 0
    for _ in range(400):
        rules = random_rules(rng)
        answers = {check_sat(rules, **v).answer for v in VARIANTS[::3]} | {chase_sat(rules).answer}
        assert len(answers) == 1
        unsat += not answers.pop()
        phi = random_rules(rng, 1, prefix="p")[0]
        assert len({check_implied(rules, phi, **v).answer for v in VARIANTS[::5]} | {chase_implied(rules, phi).answer}) == 1
    assert unsat > 20


def test_random_sets_against_exhaustive_search():
    rng, done, unsat, implied = random.Random(11), 0, 0, 0
    while done < 60:
        rules = random_rules(rng, 2, 2, ("A",))
        if sum(len(r.pattern.vars) for r in rules) > 4:
            continue
        done += 1
        want = brute_force_sat(rules)
        unsat += not want
        assert check_sat(rules).answer is want
        phi = random_rules(rng, 1, 2, ("A",), "p")[0]
        want = brute_force_implied(rules, phi)
        implied += want
        assert check_implied(rules, phi).answer is want
    assert unsat and implied


@pytest.mark.parametrize("edges,colorable", [
    ([("a", "b"), ("b", "c"), ("a", "c")], True), ([("a", "b"), ("b", "c"), ("c", "d"), ("d", "a")], True),
    ([("a", "b"), ("b", "c"), ("c", "d"), ("d", "e"), ("e", "a")], True), ([(x, y) for x in "abcd" for y in "abcd" if x < y], False),
    ([("h", x) for x in "abcde"] + [("a", "b"), ("b", "c"), ("c", "d"), ("d", "e"), ("e", "a")], False)])
def test_coloring(edges, colorable):
    assert check_sat(coloring_rules(edges)).answer is not colorable


def test_properties_of_implication():
    base = [WORKED["g11"], WORKED["g12"]]
    strong = WORKED["g13"]
    weaker = Rule("w", strong.pattern, (*strong.premise, const("y", "Q", 1)), strong.consequence)
    assert check_implied(base, weaker).answer
    assert check_implied([*base, WORKED["g05"]], strong).answer
    assert not check_sat([*SAT_CASES["ex4"][0], WORKED["g11"]]).answer


def test_cleaning_and_minimizing():
    rules, _ = SAT_CASES["ex4"]
    assert diagnose(rules)["rules"] == ["g07", "g09", "g10"]
    assert unsat_pairs([WORKED[k] for k in ("g05", "g06", "g07", "g08")]) == [("g05", "g06"), ("g06", "g07"), ("g07", "g08")]
    sigma = [WORKED["g11"], WORKED["g12"], WORKED["g13"], WORKED["g14"]]
    small = minimize(sigma)
    assert {r.rule_id for r in small} == {"g11", "g12"} and equivalent(sigma, small)


def test_units_dependencies_and_ranks():
    rules, _ = SAT_CASES["ex4"]
    host = canonical_host(rules).host()
    plans = {r.rule_id: plan_pattern(r.pattern, label_counts(host)) for r in rules}
    assert all(p.order[0] == "x" for p in plans.values())
    units = make_units(rules, host, plans)
    assert len(units) == 9
    deps = dependency_graph(rules, units, host, plans)
    assert {(a.rule_id, b.rule_id) for a, b in deps} == {("g07", "g09"), ("g09", "g10")} and len(deps) == 6
    assert all(a.binding == b.binding for a, b in deps)
    ranked = rank_units(rules, units, host, plans)
    assert sorted((u.rule_id, u.rank) for u in ranked) == [(r, k) for k, r in enumerate(("g07", "g09", "g10")) for _ in range(3)]
    assert radius(WORKED["g07"].pattern, "x") == 1 and radius(WORKED["g07"].pattern, "y") == 2
    assert choose_pivot(WORKED["g07"].pattern, ["x", "y", "z", "w"], label_counts(host)) == "x"


def test_match_counts():
    rules, _ = SAT_CASES["ex4"]
    host = canonical_host(rules).host()
    assert [len(list(matches(host, plan_pattern(r.pattern)))) for r in rules] == [10, 10, 8]


@pytest.mark.parametrize("at", ["last", "shallow"])
@pytest.mark.parametrize("steps", [1, 3, 50])
def test_splitting_keeps_matches(at, steps):
    rules = skewed_rules(8)
    host = canonical_host(rules).host()
    plan = plan_pattern(rules[1].pattern, label_counts(host))
    whole = sorted(matches(host, plan))
    found, queue, splits = [], [()], 0
    while queue:
        start, rest = queue.pop(), []
        found += list(matches(host, plan, start, budget=Budget(None, steps, at), leftovers=rest))
        splits += len(rest)
        queue += rest
    assert sorted(found) == whole and len(set(found)) == len(found)
    assert splits or steps == 50


def test_wildcards_loops_and_injective():
    host = Host([(1, "_"), (2, "a"), (3, "a")], [(1, 2, "e"), (2, 3, "_"), (3, 3, "e")])
    count = lambda text, **k: len(list(matches(host, plan_pattern(parse_rule(f"t: {text} | =>").pattern), **k)))
    assert count("x:a") == 2 and count("x:_") == 3
    assert count("x:_, y:_, x-_->y") == 3 and count("x:_, y:_, x-e->y") == 2
    assert count("x:_, x-e->x") == 1
    assert count("x:_, y:_, x-e->y, y-e->x") == 1 and count("x:_, y:_, x-e->y, y-e->x", injective=True) == 0
    assert count("x:a, y:a") == 4 and count("x:a, y:a", injective=True) == 2


def test_parser_and_codec():
    r = parse_rule('r: x:a, y:_, x-e->y | x.A = "1", y.B = x.C => y.B = 2, false')
    assert rule_from_dict(rule_to_dict(r)) == r and parse_rule(str(r).replace("s:1", '"1"').replace("i:2", "2")) == r
    assert r.premise[0] == const("x", "A", "1") and const("x", "A", 1) != const("x", "A", "1")
    for bad in ("r: x:a, x:b | =>", "r: x:a, x-e->z | =>", "r: x:a | z.A = 1 =>", "r: x:a | x.A < 1 =>", "r: x:a | x.A = 1 or x.B = 2 =>", "r: x:a | false => x.A = 1"):
        with pytest.raises(ValueError):
            parse_rule(bad)
    with pytest.raises(ValueError):
        parse_rules("r: x:a | =>\nr: x:b | =>")
    assert is_trivial(parse_rule("r: x:a | =>")) and is_trivial(parse_rule("r: x:a | x.A = 1 => x.A = 1")) and not is_trivial(r)
    assert canonical_code(parse_rule("r: x:a, y:b, x-e->y | =>").pattern) == canonical_code(parse_rule("q: u:b, w:a, w-e->u | =>").pattern)
    assert canonical_code(parse_rule("r: x:a, y:b, x-e->y | =>").pattern) != canonical_code(parse_rule("q: u:b, w:a, u-e->w | =>").pattern)


def test_simulation_is_necessary():
    from graph_rules.operators.simulation import may_match, simulation

    rng = random.Random(5)
    for _ in range(150):
        rules = random_rules(rng, 3)
        host = canonical_host(rules).host()
        for r in rules:
            found = list(matches(host, plan_pattern(r.pattern)))
            for dual in (False, True):
                assert may_match(r.pattern, host, dual) or not found
                sim = simulation(r.pattern, host, dual)
                assert all(n in sim[v] for row in found for v, n in plan_pattern(r.pattern).binding(row).items())
