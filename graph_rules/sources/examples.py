"""Worked rule sets: small cases with known answers, used by tests and by driver queries."""

from __future__ import annotations

from ..functions.rules import FALSE, Pattern, Rule, const, parse_rules, term

WORKED = {r.rule_id: r for r in parse_rules("""
g05: x:_ | => x.A = 0
g06: x:_ | => x.A = 1
g07: x:a, y:b, z:b, w:c, x-e->y, x-e->z, x-e->w | => x.A = 0, y.B = 1
g08: x:a, y:b, z:c, w:c, x-e->y, x-e->z, x-e->w | y.B = 1 => x.A = 1
g09: x:a, y:b, z:b, w:c, x-e->y, x-e->z, x-e->w | y.B = 1 => w.C = 1
g10: x:a, y:b, z:c, w:c, x-e->y, x-e->z, x-e->w | w.C = 1 => x.A = 1
g11: x:a, y:b, x-e->y | => x.A = 1
g12: x:a, y:c, x-e->y | x.A = 1, y.B = 2 => y.C = 2
g13: x:a, y:b, z:c, w:c, x-e->y, x-e->z, x-e->w | z.B = 2 => z.C = 2
g14: x:a, y:b, z:c, w:c, x-e->y, x-e->z, x-e->w | x.A = 0 => z.C = 2
""")}
TRAPS = {r.rule_id: r for r in parse_rules("""
r1: x:a, y:b, x-e->y | => x.A = y.B
r2: x:a, y:b, x-e->y | x.A = y.B => x.C = 1
r3: x:a, y:b, x-e->y | => x.C = 2
r4: x:a, y:b, x-e->y | => x.A = 7, y.B = 7
false_only: x:a, y:b, x-e->y | => false
false_guarded: x:a, y:b, x-e->y | x.A = 1 => false
make: x:a, y:b, x-e->y | => x.A = x.A
use: x:a, y:b, x-e->y | x.A = x.A => x.B = 1
need: x:a, y:b, x-e->y | x.B = 1 => x.B = 2
ab: x:a, y:b, x-e->y | x.A = 1 => x.B = 1
ba: x:a, y:b, x-e->y | x.B = 1 => x.A = 1
""")}

SAT_CASES: dict[str, tuple[list[Rule], bool]] = {
    "single_g05": ([WORKED["g05"]], True), "single_g06": ([WORKED["g06"]], True), "single_g07": ([WORKED["g07"]], True), "single_g08": ([WORKED["g08"]], True),
    "ex2a": ([WORKED["g05"], WORKED["g06"]], False), "ex2b": ([WORKED["g07"], WORKED["g08"]], False),
    "ex4": ([WORKED["g07"], WORKED["g09"], WORKED["g10"]], False),
    "pair_07_09": ([WORKED["g07"], WORKED["g09"]], True), "pair_07_10": ([WORKED["g07"], WORKED["g10"]], True), "pair_09_10": ([WORKED["g09"], WORKED["g10"]], True),
    "merge_wakes": ([TRAPS["r1"], TRAPS["r2"], TRAPS["r3"]], False), "merge_needed": ([TRAPS["r2"], TRAPS["r3"]], True),
    "shared_const": ([TRAPS["r4"], TRAPS["r2"], TRAPS["r3"]], False),
    "false_only": ([TRAPS["false_only"]], False), "false_guarded": ([TRAPS["false_guarded"]], True),
    "existence": ([TRAPS["make"], TRAPS["use"], TRAPS["need"]], False), "cyclic_deps": ([TRAPS["ab"], TRAPS["ba"]], True),
}
_BAD = Rule("bad_premise", WORKED["g11"].pattern, (const("x", "A", 0), const("x", "A", 1)), (const("y", "Z", 9),))
IMP_CASES: dict[str, tuple[list[Rule], Rule, bool]] = {
    "imp_13": ([WORKED["g11"], WORKED["g12"]], WORKED["g13"], True), "imp_13_g11": ([WORKED["g11"]], WORKED["g13"], False), "imp_13_g12": ([WORKED["g12"]], WORKED["g13"], False),
    "imp_14": ([WORKED["g11"], WORKED["g12"]], WORKED["g14"], True), "imp_14_g11": ([WORKED["g11"]], WORKED["g14"], True), "imp_14_g12": ([WORKED["g12"]], WORKED["g14"], False),
    "bad_premise": ([], _BAD, True), "empty_sigma": ([], WORKED["g13"], False), "reflexive": ([WORKED["g13"]], WORKED["g13"], True),
}


def _both_ways(edges: list[tuple[str, str]]) -> tuple[tuple[str, str, str], ...]:
    return tuple(dict.fromkeys(x for s, d in edges for x in ((s, d, "e"), (d, s, "e"))))


def coloring_rules(edges: list[tuple[str, str]]) -> list[Rule]:
    """Two rules that clash if and only if the graph of ``edges`` is 3-colourable."""
    triangle = Pattern((*((f"t{i}", "v") for i in range(3)), ("m", "m")),
                       (*_both_ways([("t0", "t1"), ("t1", "t2"), ("t0", "t2")]), *(("m", f"t{i}", "e") for i in range(3))))
    nodes = list(dict.fromkeys(x for e in edges for x in e))
    graph = Pattern(tuple((n, "v") for n in nodes), _both_ways(edges))
    return [Rule("marked", triangle, (), tuple(const(f"t{i}", "A", 0) for i in range(3))), Rule("colored", graph, (), (const(nodes[0], "A", 1),))]


def skewed_rules(m: int, depth: int = 2) -> list[Rule]:
    """A star host with one pivot, ``m`` children and ``m`` grandchildren, and a rule whose matches straggle on that pivot."""
    vars_, edges = [("x", "a")], []
    for i in range(m):
        vars_.append((f"y{i}", "b"))
        edges.append(("x", f"y{i}", "e"))
    if depth > 1:
        for i in range(m):
            vars_.append((f"z{i}", "c"))
            edges.append((f"y{i % max(1, m // 10)}", f"z{i}", "e"))
    star = Rule("star", Pattern(tuple(vars_), tuple(edges)), (), (const("x", "A", 0),))
    walk = Rule("walk", Pattern((("x", "a"), ("y", "b"), ("z", "c"), ("w", "b")), (("x", "y", "e"), ("y", "z", "e"), ("x", "w", "e"))),
                (const("x", "A", 0),), (const("z", "B", 1), term("w", "C", "w", "C")))
    return [star, walk]


__all__ = ["WORKED", "TRAPS", "SAT_CASES", "IMP_CASES", "coloring_rules", "skewed_rules", "FALSE"]
