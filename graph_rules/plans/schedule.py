"""Units of work, their dependencies and their order."""

from __future__ import annotations

from collections import defaultdict, deque
from dataclasses import dataclass

from pyspark.sql import DataFrame, functions as F

from ..functions.rules import Rule
from ..operators.kernel import Classes, Host
from .planner import PatternPlan, distances, plan_pattern, radius


@dataclass(frozen=True)
class Unit:
    """A rule with its first variables bound: one pivot image a component, or more after a split."""

    rule_id: str
    binding: tuple[int, ...]
    rank: int = 0
    cost: float = 0.0


def estimate(plan: PatternPlan, host: Host) -> float:
    """Product over extension steps of the mean degree of the step's edge label; orders units, never decides anything."""
    count = edge_counts(host)
    n = max(1, len(host.label))
    cost = 1.0
    for s in plan.steps[plan.pivots:]:
        cost = min(cost * max(1.0, count.get(s.edge, len(host.edges)) / n), 1e12)
    return cost


def edge_counts(host: Host) -> dict[str, int]:
    if "_edge_counts" not in host.__dict__:
        host._edge_counts: dict[str, int] = defaultdict(int)
        for _, _, label in host.edges:
            host._edge_counts[label] += 1
    return host._edge_counts


def label_counts(host: Host) -> dict[str, int]:
    return {k: len(v) for k, v in host.by_label.items()}


def make_units(rules: list[Rule], host: Host, plans: dict[str, PatternPlan] | None = None) -> list[Unit]:
    """Every rule with every pivot vector whose labels fit."""
    counts = label_counts(host)
    units = []
    for r in rules:
        plan = plans[r.rule_id] if plans is not None else plan_pattern(r.pattern, counts)
        cost = estimate(plan, host)
        vectors: list[tuple[int, ...]] = [()]
        for s in plan.steps[: plan.pivots]:
            vectors = [(*v, n) for v in vectors for n in host.nodes(s.label)]
        units += [Unit(r.rule_id, v, cost=cost) for v in vectors]
    return units


def reach(host: Host, start: int, hops: int) -> set[int]:
    """Nodes within ``hops`` undirected steps."""
    seen, edge = {start}, {start}
    for _ in range(hops):
        edge = {m for n in edge for m in host.all_out.get(n, set()) | host.all_into.get(n, set())} - seen
        seen |= edge
    return seen


def rule_dependencies(rules: list[Rule]) -> set[tuple[str, str]]:
    """(a, b): an attribute that a forces occurs in a premise of b."""
    readers: dict[str, set[str]] = defaultdict(set)
    for r in rules:
        for x in r.premise:
            for a in x.attrs():
                readers[a].add(r.rule_id)
    return {(r.rule_id, b) for r in rules for x in r.consequence for a in x.attrs() for b in readers[a]}


def dependency_graph(rules: list[Rule], units: list[Unit], host: Host, plans: dict[str, PatternPlan]) -> set[tuple[Unit, Unit]]:
    """Edges between units of dependent rules whose second pivot lies within the first pattern's radius of the first pivot."""
    depends = rule_dependencies(rules)
    by_pivot: dict[tuple[str, int], list[Unit]] = defaultdict(list)
    for u in units:
        for p in u.binding[: plans[u.rule_id].pivots]:
            by_pivot[u.rule_id, p].append(u)
    targets: dict[str, list[str]] = defaultdict(list)
    for a, b in depends:
        targets[a].append(b)
    out = set()
    for u in units:
        plan = plans[u.rule_id]
        for i, p in enumerate(u.binding[: plan.pivots]):
            near = reach(host, p, max(distances(plan.pattern, plan.steps[i].var).values()))
            for b in targets[u.rule_id]:
                for n in near:
                    out |= {(u, w) for w in by_pivot.get((b, n), ()) if w != u}
    return out


def topological_ranks(nodes: list, edges: set[tuple]) -> dict:
    """Longest-path ranks; a strongly connected group shares one rank."""
    out: dict = defaultdict(list)
    for a, b in edges:
        out[a].append(b)
    index, low, comp, stack, order = {}, {}, {}, [], []
    for start in nodes:  # iterative depth-first search for strong components
        if start in index:
            continue
        work = [(start, iter(out[start]))]
        index[start] = low[start] = len(index)
        stack.append(start)
        while work:
            v, it = work[-1]
            for w in it:
                if w not in index:
                    index[w] = low[w] = len(index)
                    stack.append(w)
                    work.append((w, iter(out[w])))
                    break
                if w not in comp:
                    low[v] = min(low[v], index[w])
            else:
                work.pop()
                if work:
                    low[work[-1][0]] = min(low[work[-1][0]], low[v])
                if low[v] == index[v]:
                    while True:
                        w = stack.pop()
                        comp[w] = len(order)
                        if w == v:
                            break
                    order.append(v)
    incoming: dict[int, set[int]] = defaultdict(set)
    for a, b in edges:
        if comp[a] != comp[b]:
            incoming[comp[b]].add(comp[a])
    rank: dict[int, int] = {}
    for c in range(len(order) - 1, -1, -1):  # components come out in reverse topological order
        rank[c] = max((rank[p] + 1 for p in incoming[c] if p in rank), default=0)
    return {n: rank[comp[n]] for n in nodes}


def rank_rules(rules: list[Rule]) -> dict[str, int]:
    """Dependency ranks of rules; premise-free rules come first.

    Attributes stand between writers and readers, so the graph has an edge an occurrence and not one a pair of rules.
    """
    edges = {(r.rule_id, ("attr", a)) for r in rules for x in r.consequence for a in x.attrs()}
    edges |= {(("attr", a), r.rule_id) for r in rules for x in r.premise for a in x.attrs()}
    rank = topological_ranks([*(r.rule_id for r in rules), *{n for e in edges for n in e if isinstance(n, tuple)}], edges)
    return {r.rule_id: 0 if not r.premise else rank[r.rule_id] + 1 for r in rules}


def order_rules(rules: list[Rule], order: str = "dependency", seed: int = 0) -> list[Rule]:
    """``dependency`` (small patterns first within a rank, so that a cheap conflict ends the search early), ``premise_free_first``, ``given`` or ``random``."""
    if order == "dependency":
        rank = rank_rules(rules)
        return sorted(rules, key=lambda r: (rank[r.rule_id], r.pattern.size()))
    if order == "premise_free_first":
        return sorted(rules, key=lambda r: bool(r.premise))
    if order == "random":
        import random

        out = list(rules)
        random.Random(seed).shuffle(out)
        return out
    return list(rules)


def rank_units(rules: list[Rule], units: list[Unit], host: Host, plans: dict[str, PatternPlan], initial: Classes | None = None,
               unit_level: bool = True) -> list[Unit]:
    """Units with ranks, in queue order: rank, then heavy first.

    With ``initial`` classes, a unit whose rule has a premise that some of its matches can already satisfy from them goes first: its attributes
    all occur among the initial terms.
    """
    if unit_level:
        edges = dependency_graph(rules, units, host, plans)
        rank = topological_ranks(units, edges)
    else:
        by_rule = rank_rules(rules)
        rank = {u: by_rule[u.rule_id] for u in units}
    known = {t[1] for terms, _ in (initial.groups().values() if initial else ()) for t in terms}
    attrs = {r.rule_id: {a for x in r.premise for a in x.attrs()} for r in rules}
    out = []
    for u in units:
        first = not attrs[u.rule_id] or (initial is not None and attrs[u.rule_id] <= known)
        out.append(Unit(u.rule_id, u.binding, 0 if first and initial is not None else rank[u], u.cost))
    return sorted(out, key=lambda u: (u.rank, -u.cost, u.rule_id, u.binding))


def rule_dependencies_df(rules_df: DataFrame) -> DataFrame:
    """(src, dst) rule dependencies of a rule table of any size: an equi-join on the attribute name."""
    def used(side: str) -> DataFrame:
        lits = rules_df.select("rule_id", F.explode(side).alias("x"))
        return lits.select("rule_id", F.explode(F.array_compact(F.array("x.lattr", "x.rattr"))).alias("attr")).distinct()

    return used("consequence").select(F.col("rule_id").alias("src"), "attr").join(
        used("premise").select(F.col("rule_id").alias("dst"), "attr"), "attr").select("src", "dst").distinct()


__all__ = ["Unit", "make_units", "dependency_graph", "rank_units", "rank_rules", "order_rules", "rule_dependencies", "rule_dependencies_df", "topological_ranks", "reach", "estimate", "radius", "label_counts"]
