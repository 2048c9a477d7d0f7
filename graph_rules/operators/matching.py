"""Homomorphic matching on large graphs as joins.

``match_pattern`` turns a plan into a chain of equi-joins on one-label edge tables: the first edge is scanned, each next one is joined at a
bound variable, edges between bound variables are semi-joins, node labels are semi-joins only where the graph's schema does not imply
them.  Premise attributes are fetched where their variables get bound.  ``frontier_matches`` runs many rules in one plan: rules and steps
are rows, and each step joins the frontier of partial bindings with the edges.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from ..functions.rules import WILDCARD, Literal, Pattern, Rule
from ..plans.planner import PatternPlan, plan_pattern
from ..plans.staging import Staged
from ..sources.graph import PropertyGraph


def _ids(graph: PropertyGraph, label: str, name: str) -> DataFrame:
    return graph.nodes_with(None if label == WILDCARD else label).select(F.col("node_id").alias(name))


def _edge(graph: PropertyGraph, label: str, src: str, dst: str) -> DataFrame:
    """(src, dst) of an edge label; a wildcard sees each pair once."""
    found = graph.edges_with(None if label == WILDCARD else label).select(F.col("src").alias(src), F.col("dst").alias(dst))
    return found.distinct() if label == WILDCARD else found


def edge_histogram(graph: PropertyGraph) -> dict[str, int]:
    return {r["label"]: r["n"] for r in graph.edges.groupBy("label").agg(F.count("*").alias("n")).collect()}


def join_premise(plan_names: list[str], new: str, premise: tuple[Literal, ...]) -> list[Literal]:
    """Premise literals that become checkable when ``new`` joins the bound names."""
    return [x for x in premise if new in x.vars() and x.vars() <= set(plan_names)]


def attach(graph: PropertyGraph, found: DataFrame, var: str, label: str, attrs: list[str]) -> DataFrame:
    """``found`` with columns ``var.attr``; absent attributes are null."""
    if not attrs:
        return found
    side = graph.nodes_with(None if label == WILDCARD else label).select(
        F.col("node_id").alias(var), *[F.element_at("attrs", F.lit(a)).alias(f"{var}.{a}") for a in attrs])
    return found.join(side, var)


def holds(literal: Literal) -> Column:
    """Whether a literal holds, over columns ``var.attr``: absent means no."""
    if literal.kind == "false":
        return F.lit(False)
    left = F.col(f"`{literal.lvar}.{literal.lattr}`")
    right = F.lit(literal.const) if literal.kind == "const" else F.col(f"`{literal.rvar}.{literal.rattr}`")
    return F.coalesce(left == right, F.lit(False))


def _needs(literals: tuple[Literal, ...], var: str) -> list[str]:
    return sorted({a for x in literals for v, a in ((x.lvar, x.lattr), (x.rvar, x.rattr)) if v == var})


def match_pattern(graph: PropertyGraph, pattern: Pattern, injective: bool = False, premise: tuple[Literal, ...] = (),
                  also: tuple[Literal, ...] = (), plan: PatternPlan | None = None, implied_labels: bool = False) -> DataFrame:
    """All bindings, one bigint column a variable; with ``premise``, only those that satisfy it.

    ``also`` names literals whose attributes are wanted as columns.  ``implied_labels`` states that edge labels determine the labels of their ends.
    A disconnected pattern joins its parts on the equalities of the premise between them, and by product only without any.
    """
    plan = plan or plan_pattern(pattern)
    wanted = (*premise, *also)
    parts = [_match_part(graph, pattern, part, plan, injective, premise, wanted, implied_labels) for part in pattern.components()]
    out, names = parts[0], set(pattern.components()[0])
    rest = list(zip(pattern.components()[1:], parts[1:], strict=True))
    while rest:
        def links(part: list[str], names: set[str] = names) -> list[Literal]:
            return [x for x in premise if x.kind == "term" and ({x.lvar, x.rvar} & names) and ({x.lvar, x.rvar} & set(part)) and x.vars() <= names | set(part)]

        rest.sort(key=lambda p: -len(links(p[0])))
        part, df = rest.pop(0)
        on = links(part)
        cond = None
        for x in on:
            eq = F.col(f"`{x.lvar}.{x.lattr}`") == F.col(f"`{x.rvar}.{x.rattr}`")
            cond = eq if cond is None else cond & eq
        out = out.join(df, cond) if cond is not None else out.crossJoin(df)
        names |= set(part)
    for x in premise:
        if not any(x.vars() <= set(p) for p in pattern.components()):
            out = out.where(holds(x))
    if injective:
        order = pattern.names
        for i, a in enumerate(order):
            for b in order[i + 1:]:
                if not any({a, b} <= set(p) for p in pattern.components()):
                    out = out.where(F.col(a) != F.col(b))
    return out.select(*[F.col(f"`{c}`") for c in (*pattern.names, *sorted({f"{v}.{a}" for v in pattern.names for a in _needs(wanted, v)}))])


def _match_part(graph: PropertyGraph, pattern: Pattern, part: list[str], plan: PatternPlan, injective: bool, premise, wanted, implied: bool) -> DataFrame:
    order = [v for v in plan.order if v in part]
    bound: list[str] = []
    out: DataFrame | None = None
    done: set[tuple[str, str, str]] = set()

    def settle(out: DataFrame, new: str) -> DataFrame:
        label = pattern.label(new)
        attrs = _needs(wanted, new)
        if attrs:
            out = attach(graph, out, new, label, attrs)
        elif label != WILDCARD and bound[0:1] != [new] and not implied:
            out = out.join(_ids(graph, label, new), new, "left_semi")
        for x in join_premise(bound, new, premise):
            out = out.where(holds(x))
        if injective:
            for other in bound[:-1]:
                out = out.where(F.col(other) != F.col(new))
        for e in pattern.edges:
            if e not in done and new in e[:2] and e[0] in bound and e[1] in bound:
                done.add(e)
                s, d, label_ = e
                if s == d:
                    loops = _edge(graph, label_, "__s", "__d").where("__s = __d").select(F.col("__s").alias(s)).distinct()
                    out = out.join(loops, s, "left_semi")
                else:
                    out = out.join(_edge(graph, label_, s, d), [s, d], "left_semi")
        return out

    edges_left = [e for e in pattern.edges if e[0] in part]
    first = order[0]
    bound.append(first)
    start = next((e for e in edges_left if first in e[:2] and e[0] != e[1]), None)
    if start is None or not implied:
        out = _ids(graph, pattern.label(first), first)
    else:  # the scan of the first edge gives the pivot, too
        s, d, label = start
        other = d if s == first else s
        done.add(start)
        out = settle(_edge(graph, label, s, d), first)
        bound.append(other)
        out = settle(out, other)
        order = [first, other, *[v for v in order if v not in (first, other)]]
    if start is None or not implied:
        out = settle(out, first)
    for v in order[len(bound):]:
        e = next(e for e in edges_left if e not in done and v in e[:2] and ({e[0], e[1]} - {v}) & set(bound))
        done.add(e)
        s, d, label = e
        old = s if d == v else d
        out = out.join(_edge(graph, label, s, d), old)
        bound.append(v)
        out = settle(out, v)
    return out


_LITERALS = "array<struct<l: string, c: string, r: string>>"
_STEPS = f"rule_id string, label string, anchor int, edge string, forward boolean, entry string, out boolean, needs array<string>, due {_LITERALS}, asked {_LITERALS}, places array<int>"
_CHECKS = "rule_id string, a int, b int, edge string"
SMALL_BYTES = 4 << 20


def _rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A table of the driver; broadcast if small, since Spark does not know the size of such a table and would shuffle what it is joined with."""
    df = spark.createDataFrame(rows, schema)
    return F.broadcast(df) if len(repr(rows)) <= SMALL_BYTES else df


def _literal_key(x: Literal, order: list[str]) -> tuple:
    """(left, constant, right) with terms as keys ``position.attribute``; nothing equals the left side of ``false``."""
    if x.kind == "false":
        return None, None, None
    return f"{order.index(x.lvar)}.{x.lattr}", x.const, None if x.kind == "const" else f"{order.index(x.rvar)}.{x.rattr}"


def _true(literals: str) -> Column:
    """Whether all literals hold under the values in the row; an absent attribute equals nothing."""
    value = lambda k: F.try_element_at("vals", k)
    return F.forall(literals, lambda x: F.coalesce(value(x["l"]) == F.coalesce(x["c"], value(x["r"])), F.lit(False)))


def frontier_matches(graph: PropertyGraph, rules: list[Rule], premise: bool = False) -> DataFrame:
    """(rule_id, binding) of every match of many connected rules; ``binding`` is in the order of the pattern's variables."""
    return judged_frontier(graph, rules, premise, False).select("rule_id", "binding")


def judged_frontier(graph: PropertyGraph, rules: list[Rule], premise: bool = True, consequence: bool = True) -> DataFrame:
    """(rule_id, binding, ok) of every match of many connected rules, with ``ok``: whether the consequence holds.

    Rules are data: a plan row a (rule, step), joined with the frontier on the rule and with the edges on (label, bound end).  The plan table has
    as many rows as the rules have variables and is broadcast if small.  Edges meet the label and the named attributes of their far end before they meet
    the frontier, so matches are never shuffled to look a value up: a row carries the values that its rule's literals still name.  With ``premise``, only matches
    that satisfy it; a literal is tested at the step that binds its last variable.  Only matches that go on are written; the last step of a
    rule streams into what reads it.  Without rules there are no rows.
    """
    spark = graph.spark
    if not rules:
        return spark.createDataFrame([], "rule_id string, binding array<bigint>, ok boolean")
    plans = {r.rule_id: plan_pattern(r.pattern) for r in rules}
    if any(p.pivots > 1 for p in plans.values()):
        raise ValueError("frontier matching takes connected patterns")
    steps: dict[tuple[int, bool], list[tuple]] = {}  # (depth, whether the rule ends there): plan rows
    checks: dict[int, list[tuple]] = {}
    named: set[str] = set()
    for r in rules:
        p = plans[r.rule_id]
        used = (*(r.premise if premise else ()), *(r.consequence if consequence else ()))
        for i, s in enumerate(p.steps):
            last = i == len(p.steps) - 1
            nxt = p.steps[1] if s.anchor is None and len(p.steps) > 1 else None
            entry = None if nxt is None or nxt.edge == WILDCARD else nxt.edge
            needs = _needs(used, s.var)
            named |= set(needs)
            due = [_literal_key(x, p.order) for x in r.premise if premise and max(p.order.index(v) for v in x.vars()) == i]
            asked = [_literal_key(x, p.order) for x in r.consequence if consequence] if last else []
            steps.setdefault((i, last), []).append((r.rule_id, None if s.label == WILDCARD else s.label, s.anchor, None if s.edge in (None, WILDCARD) else s.edge, s.forward, entry,
                                                    nxt.forward if nxt else None, needs, due, asked, [p.order.index(v) for v in r.pattern.names]))
            checks.setdefault(i, []).extend((r.rule_id, a, b, None if e == WILDCARD else e) for a, b, e in s.checks)
    none = F.create_map().cast("map<string,string>")
    values = F.map_filter("attrs", lambda k, _: k.isin(sorted(named))) if named else none
    nodes = graph.nodes.select("node_id", F.col("label").alias("node_label"), values.alias("found"))

    def labelled(labels: set) -> DataFrame:
        return nodes if None in labels else nodes.where(F.col("node_label").isin(sorted(labels)))

    def either(wanted: set[tuple]) -> DataFrame:
        """Edges (src, dst, label, forward) of the wanted (label, direction) pairs; a wildcard, label null, sees each pair once."""
        parts = []
        for forward in sorted({f for _, f in wanted}):
            turned = graph.edges if forward else graph.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "label")
            labels = {e for e, f in wanted if f == forward}
            if names := sorted(labels - {None}):
                parts.append(turned.where(F.col("label").isin(names)).select("src", "dst", "label", F.lit(forward).alias("forward")))
            if None in labels:
                parts.append(turned.select("src", "dst", F.lit(None).cast("string").alias("label"), F.lit(forward).alias("forward")).distinct())
        return reduce(DataFrame.unionByName, parts)

    def tested(frontier: DataFrame, depth: int, ids: set[str]) -> DataFrame:
        """The rows whose edges between bound variables exist: one semi-join for the first such edge of every rule, one for the second."""
        at = [c for c in checks.get(depth, []) if c[0] in ids]
        turns: dict[str, int] = {}
        rounds: dict[int, list[tuple]] = {}
        for c in at:
            turns[c[0]] = turns.get(c[0], -1) + 1
            rounds.setdefault(turns[c[0]], []).append(c)
        columns = frontier.columns
        for chosen in rounds.values():
            pairs = either({(c[3], True) for c in chosen}).select("src", "dst", F.col("label").alias("on"))
            names = sorted({c[0] for c in chosen})
            marked = frontier.where(F.col("rule_id").isin(names)).join(_rows(spark, chosen, _CHECKS), "rule_id").withColumn("s", F.get("binding", F.col("a"))).withColumn("d", F.get("binding", F.col("b")))
            held = marked.join(pairs, (F.col("s") == F.col("src")) & (F.col("d") == F.col("dst")) & F.col("edge").eqNullSafe(F.col("on")), "left_semi").select(*columns)
            free = frontier.where(~F.col("rule_id").isin(names))
            frontier = free.unionByName(held) if len(names) < len(ids) else held
        return frontier

    def bound(rows: DataFrame, depth: int, chosen: list[tuple], binding: Column, vals: Column | None) -> DataFrame:
        own = F.transform_keys(F.map_filter("found", lambda k, _: F.array_contains("needs", k)), lambda k, _: F.concat(F.lit(f"{depth}."), k))
        more = rows.select("rule_id", binding.alias("binding"), (own if vals is None else F.map_concat(vals, own)).alias("vals") if named else none.alias("vals"), "due", "asked", "places")
        return tested(more.where(_true("due")), depth, {c[0] for c in chosen})

    def begun(chosen: list[tuple]) -> DataFrame:
        parts, array = [], F.array("node_id")
        labels = {c[1] for c in chosen} - {None}
        if labels:
            fixed = [c for c in chosen if c[1] is not None]
            parts.append(bound(labelled(labels).join(_rows(spark, fixed, _STEPS), F.col("label") == F.col("node_label")), 0, fixed, array, None))
        entered = [c for c in chosen if c[1] is None and c[5] is not None]
        if entered:  # an unlabelled pivot starts at the ends of its first edge, else at every node
            ends = either({(c[5], c[6]) for c in entered}).select(F.col("src").alias("node_id"), F.col("label").alias("on"), F.col("forward").alias("way")).distinct()
            ends = ends.join(nodes, "node_id", "left") if any(c[7] for c in entered) else ends.withColumn("found", none)
            ends = ends.withColumn("found", F.coalesce("found", none))
            parts.append(bound(ends.join(_rows(spark, entered, _STEPS), (F.col("entry") == F.col("on")) & (F.col("out") == F.col("way"))), 0, entered, array, None))
        if free := [c for c in chosen if c[1] is None and c[5] is None]:
            parts.append(bound(nodes.crossJoin(_rows(spark, free, _STEPS)), 0, free, array, None))
        return reduce(DataFrame.unionByName, parts)

    def extended(frontier: DataFrame, depth: int, chosen: list[tuple]) -> DataFrame:
        hops = either({(c[3], c[4]) for c in chosen}).withColumnRenamed("label", "on").join(labelled({c[1] for c in chosen}), F.col("dst") == F.col("node_id"))
        ahead = frontier.select("rule_id", "binding", "vals").join(_rows(spark, chosen, _STEPS), "rule_id").withColumn("at", F.get("binding", F.col("anchor"))).withColumnRenamed("forward", "fw")
        ahead = ahead.join(hops, (F.col("at") == F.col("src")) & F.col("edge").eqNullSafe(F.col("on")) & (F.col("fw") == F.col("forward"))).where("label is null or label = node_label")
        return bound(ahead, depth, chosen, F.concat("binding", F.array("dst")), F.col("vals"))

    complete, frontier = [], None
    for depth in range(max(len(p.steps) for p in plans.values())):
        for last in (True, False):
            chosen = steps.get((depth, last))
            if chosen:
                found = begun(chosen) if depth == 0 else extended(frontier, depth, chosen)
                if last:
                    complete.append(found.select("rule_id", F.transform("places", lambda i: F.get(F.col("binding"), i)).alias("binding"), _true("asked").alias("ok")))
                else:
                    ahead = found.select("rule_id", "binding", "vals")
                    frontier = Staged(ahead, "frontier").df if depth else ahead
    return reduce(DataFrame.unionByName, complete)


def neighborhood(graph: PropertyGraph, seeds: DataFrame, hops: int, seed_col: str = "node_id") -> DataFrame:
    """(seed, node) of all nodes within ``hops`` undirected steps of each seed, itself included."""
    both = graph.edges.select("src", "dst").unionByName(graph.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
    reached = seeds.select(F.col(seed_col).alias("seed"), F.col(seed_col).alias("node")).distinct()
    for _ in range(hops):
        step = reached.join(both, F.col("node") == F.col("src")).select("seed", F.col("dst").alias("node"))
        reached = reached.unionByName(step).distinct()
    return reached
