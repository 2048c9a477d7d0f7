"""Exhaustive oracles for tiny rule sets: try every population of the canonical host over a bounded set of values."""

from __future__ import annotations

import itertools

from ..functions.rules import Rule, desugar
from ..plans.planner import plan_pattern
from .canonical import Model, canonical_host, holds, rule_host
from .kernel import matches


def _values(rules: list[Rule], terms: int) -> list[str]:
    constants = {x.const for r in rules for x in (*r.premise, *r.consequence) if x.kind == "const"}
    return sorted(constants) + [f"fresh:{i}" for i in range(terms)]


def _attributes(rules: list[Rule]) -> list[str]:
    return sorted({a for r in rules for x in (*r.premise, *r.consequence) for a in x.attrs()})


def _populations(graph, rules: list[Rule], limit: int):
    """All ways to give each term no value, a constant of the rules or a fresh value; fresh values are numbered in order of use."""
    terms = [(n, a) for n, _ in graph.nodes for a in _attributes(rules)]
    constants = sorted({x.const for r in rules for x in (*r.premise, *r.consequence) if x.kind == "const"})
    count = 0

    def grow(i: int, attrs: dict, fresh: int):
        nonlocal count
        if i == len(terms):
            count += 1
            if count > limit:
                raise ValueError("too many populations")
            yield dict(attrs)
            return
        yield from grow(i + 1, attrs, fresh)
        for v in (*constants, *(f"fresh:{k}" for k in range(fresh + 1))):
            attrs[terms[i]] = v
            yield from grow(i + 1, attrs, max(fresh, int(v[6:]) + 1) if v.startswith("fresh:") else fresh)
        attrs.pop(terms[i], None)

    yield from grow(0, {}, 0)


def _all_matches(graph, rules: list[Rule]) -> list[tuple[Rule, dict]]:
    host = graph.host()
    return [(r, plan.binding(row)) for r in rules for plan in [plan_pattern(r.pattern)] for row in matches(host, plan)]


def _obeys(model: Model, found: list[tuple[Rule, dict]]) -> bool:
    return all(not all(holds(model, x, b) for x in r.premise) or all(holds(model, x, b) for x in r.consequence) for r, b in found)


def brute_force_sat(rules: list[Rule], limit: int = 2_000_000) -> bool:
    rules = [desugar(r) for r in rules]
    graph = canonical_host(rules)
    found = _all_matches(graph, rules)
    return any(_obeys(Model(graph, attrs), found) for attrs in _populations(graph, rules, limit))


def brute_force_implied(rules: list[Rule], phi: Rule, limit: int = 2_000_000) -> bool:
    rules, phi = [desugar(r) for r in rules], desugar(phi)
    graph, identity = rule_host(phi)
    found = _all_matches(graph, rules)
    for attrs in _populations(graph, [*rules, phi], limit):
        m = Model(graph, attrs)
        if all(holds(m, x, identity) for x in phi.premise) and _obeys(m, found) and not all(holds(m, x, identity) for x in phi.consequence):
            return False
    return True
