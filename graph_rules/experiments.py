"""Experiment workloads: mined and synthetic rule sets, processors, sizes and split thresholds.

``python -m graph_rules.experiments NAME [DIR] [RUNS]`` prints one JSON row a measurement; NAME is one of the keys of ``EXPERIMENTS``, RUNS the runs that a
time is the mean of (five by default, as published).
"""

from __future__ import annotations

import json
import statistics
import sys
import time
from collections.abc import Callable, Iterator

from pyspark.sql import SparkSession

from .functions.rules import Rule
from .operators.chase import chase_implied
from .operators.kernel import Budget
from .operators.reason import check_implied, check_sat
from .plans.engine import check_implied_many, check_implied_parallel, check_sat_parallel
from .sources import generate
from .sources.examples import skewed_rules
from .sources.graph import activity_graph, commerce_graph, dialogue_graph, document_graph, web_graph

RUNS = 5
GRAPHS = {"commerce": commerce_graph, "document": document_graph, "activity": activity_graph, "dialogue": dialogue_graph, "web": web_graph,
          "activity_refined": lambda spark, d: activity_graph(spark, d, refined=True)}


def timed(call: Callable, runs: int = RUNS) -> tuple[float, object]:
    """Mean seconds over ``runs`` runs, and the last result."""
    times, out = [], None
    for _ in range(runs):
        began = time.monotonic()
        out = call()
        times.append(time.monotonic() - began)
    return statistics.mean(times), out


def mined_set(spark: SparkSession, d: str, name: str, noise: int = 10, conflict: bool = False, min_support: int = 20) -> tuple[list[Rule], list[Rule]]:
    """Rules mined from a graph (``all``: from every graph) with random rules for satisfiability, and implication queries: some rules weakened.

    A graph without a rule raises: nothing else stands in for a mined set.
    """
    names = list(GRAPHS) if name == "all" else [name]
    mined, profile = [], None
    for n in names:
        graph = GRAPHS[n](spark, d)
        found = generate.mine_rules(graph, min_support)
        if not found:
            raise ValueError(f"no rule of support {min_support} holds on the {n} graph")
        mined += [Rule(f"{n}_{r.rule_id}", r.pattern, r.premise, r.consequence) for r in found]
        profile = profile or generate.graph_profile(graph)
    return generate.inject_rules(mined, profile, noise, 1, conflict), generate.weakened(mined, 5, 2)


def sequential(spark: SparkSession, d: str, runs: int = RUNS) -> Iterator[dict]:
    """Sequential times and the chase baseline on mined sets; implication queries are weakened rules and rules held out."""
    for name in (*GRAPHS, "all"):
        rules, phis = mined_set(spark, d, name)
        asked = [(rules, p) for p in phis] + generate.hold_one_out(rules, 5, 4)
        sat, v = timed(lambda rules=rules: check_sat(rules), runs)
        imp, answers = timed(lambda asked=asked: [check_implied(r, p).answer for r, p in asked], runs)
        base, _ = timed(lambda asked=asked: [chase_implied(r, p).answer for r, p in asked], runs)
        yield {"set": name, "rules": len(rules), "sat_s": sat, "satisfiable": v.answer, "imp_s": imp, "implied": sum(answers), "asked": len(asked), "chase_imp_s": base, "chase_ratio": base / max(imp, 1e-9)}


def synthetic(spark: SparkSession, d: str, n: int, k: int, l: int, seed: int = 3) -> tuple[list[Rule], Rule]:  # noqa: E741
    profile = generate.graph_profile(commerce_graph(spark, d))
    rules = generate.generate_rules(profile, n, k, l, seed)
    return rules, generate.generate_rule(profile, n + 1, k, l, seed)


VARIANTS = {"full": {}, "not_pipelined": {"pipelined": False}, "not_split": {"splitting": False}, "unordered": {"ordered": False}, "shared": {"share": True}}


def scalability_fit(rows: list[tuple[int, float]], sequential_s: float) -> tuple[float, float]:
    """(c, largest ratio to the fit) of T = c * t / p over (p, T): how far the times are from falling in proportion to the workers."""
    c = sum(t * sequential_s / p for p, t in rows) / sum((sequential_s / p) ** 2 for p, _ in rows)
    return c, max(t / (c * sequential_s / p) for p, t in rows)


def processors(spark: SparkSession, d: str, runs: int = RUNS, name: str = "all", workers: tuple[int, ...] = (1, 2, 4, 8)) -> Iterator[dict]:
    """Parallel satisfiability and implication of a mined set by number of workers, with ablations, on one replicated host; at the end the fit of the parallel cost bound."""
    rules, phis = mined_set(spark, d, name)
    sat, _ = timed(lambda: check_sat(rules), runs)
    imp, _ = timed(lambda: check_implied(rules, phis[0]), runs)
    fits: dict[str, list[tuple[int, float]]] = {}
    for p in workers:
        for variant, o in VARIANTS.items():
            t, v = timed(lambda p=p, o=o: check_sat_parallel(spark, rules, mode="replicated", workers=p, **o), runs)
            u, w = timed(lambda p=p, o=o: check_implied_parallel(spark, rules, phis[0], workers=p, **o), runs)
            fits.setdefault(variant, []).append((p, t))
            yield {"set": name, "workers": p, "variant": variant, "sat_s": t, "imp_s": u, "sequential_sat_s": sat, "sequential_imp_s": imp, "splits": v.stats.splits, "waves": v.stats.waves,
                   "bytes": v.stats.bytes, "satisfiable": v.answer, "implied": w.answer}
    for variant, rows in fits.items():
        c, worst = scalability_fit(rows, sat)
        yield {"set": name, "variant": variant, "fit_c": c, "largest_ratio_to_fit": worst, "speedup": rows[0][1] / rows[-1][1]}


def _sweep(spark: SparkSession, d: str, settings: list[tuple[int, int, int]], workers: int, runs: int, ablations: bool = False, queries: int = 200) -> Iterator[dict]:
    profile = generate.graph_profile(commerce_graph(spark, d))
    for n, k, l in settings:  # noqa: E741
        rules = generate.generate_rules(profile, n, k, l, 3)
        phis = [generate.generate_rule(profile, n + 1 + i, k, l, 3) for i in range(queries)]
        clashing, implied = generate.inject_rules(rules, profile, 2, 1, conflict=True), generate.weakened(rules, queries, 5)
        row = {"rules": n, "k": k, "l": l, "workers": workers, "queries": queries}
        row["sat_s"], v = timed(lambda rules=rules: check_sat(rules), runs)
        row["parallel_sat_s"], w = timed(lambda rules=rules: check_sat_parallel(spark, rules, workers=workers), runs)
        row["one_worker_sat_s"], _ = timed(lambda rules=rules: check_sat_parallel(spark, rules, workers=1, tasks_per_worker=1), 1)
        row["unsat_s"], x = timed(lambda clashing=clashing: check_sat(clashing), runs)
        row["parallel_unsat_s"], y = timed(lambda clashing=clashing: check_sat_parallel(spark, clashing, workers=workers), runs)
        row["imp_s"], a = timed(lambda rules=rules, phis=phis: [check_implied(rules, p).answer for p in phis], runs)
        row["chase_imp_s"], b = timed(lambda rules=rules, phis=phis: [chase_implied(rules, p).answer for p in phis], 1)
        row["parallel_imp_s"], c = timed(lambda rules=rules, phis=phis: check_implied_many(spark, rules, phis, workers=workers), runs)
        row["implied_imp_s"], _ = timed(lambda rules=rules, implied=implied: [check_implied(rules, p).answer for p in implied], runs)
        row["agree"] = v.answer is w.answer and x.answer is y.answer is False and a == b == [c[p.rule_id].answer for p in phis]
        row |= {"bytes": w.stats.bytes, "sat_gain": row["sat_s"] / row["parallel_sat_s"], "imp_gain": row["imp_s"] / row["parallel_imp_s"], "chase_gain": row["chase_imp_s"] / row["parallel_imp_s"]}
        if ablations:
            for variant, o in VARIANTS.items():
                row[f"{variant}_sat_s"], _ = timed(lambda rules=rules, o=o: check_sat_parallel(spark, rules, workers=workers, **o), runs)
        yield row


def rule_counts(spark: SparkSession, d: str, runs: int = RUNS, counts: tuple[int, ...] = (2000, 4000, 6000, 8000, 10000), workers: int = 4) -> Iterator[dict]:
    return _sweep(spark, d, [(n, 6, 5) for n in counts], workers, runs, ablations=True)


def pattern_sizes(spark: SparkSession, d: str, runs: int = RUNS, sizes: tuple[int, ...] = (4, 6, 8, 10), n: int = 5000, workers: int = 4) -> Iterator[dict]:
    return _sweep(spark, d, [(n, k, 3) for k in sizes], workers, runs)


def literal_counts(spark: SparkSession, d: str, runs: int = RUNS, counts: tuple[int, ...] = (1, 2, 3, 4, 5), n: int = 5000, workers: int = 4) -> Iterator[dict]:
    return _sweep(spark, d, [(n, 5, x) for x in counts], workers, runs)


def thresholds(spark: SparkSession, d: str, runs: int = RUNS, seconds: tuple[float, ...] = (0.1, 0.5, 1, 2, 4, 8), m: int = 60, workers: int = 4) -> Iterator[dict]:
    """Split threshold, for satisfiability and implication, on a straggler workload and a mined set: balance against communication."""
    for name, rules, phi in (("star", skewed_rules(m), None), ("mined", *(lambda r, p: (r, p[0]))(*mined_set(spark, d, "all")))):
        for s in seconds:
            t, v = timed(lambda s=s, rules=rules: check_sat_parallel(spark, rules, mode="replicated", workers=workers, budget=Budget(s, None)), runs)
            per = v.stats.per_task_seconds
            row = {"set": name, "threshold_s": s, "sat_s": t, "splits": v.stats.splits, "waves": v.stats.waves, "deltas": v.stats.deltas, "bytes": v.stats.bytes,
                   "longest_task_s": max(per), "median_task_s": statistics.median(per)}
            if phi is not None:
                row["imp_s"], _ = timed(lambda s=s, rules=rules, phi=phi: check_implied_parallel(spark, rules, phi, workers=workers, budget=Budget(s, None)), runs)
            yield row


EXPERIMENTS = {"sequential": sequential, "processors": processors, "rule_counts": rule_counts, "pattern_sizes": pattern_sizes, "literal_counts": literal_counts, "thresholds": thresholds}


def main() -> None:
    name, d = sys.argv[1], sys.argv[2] if len(sys.argv) > 2 else "/root/testdata/sf0.1"
    runs = int(sys.argv[3]) if len(sys.argv) > 3 else RUNS
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    for row in EXPERIMENTS[name](spark, d, runs):
        print(json.dumps({"experiment": name, **row}), flush=True)


if __name__ == "__main__":
    main()
