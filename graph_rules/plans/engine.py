"""Parallel satisfiability and implication: units dealt to more tasks than there are slots, exchanged class facts, splitting, early stop.

Two modes.  ``by_host`` uses that a connected pattern stays in one component of the canonical graph: a task gets some components, largest
dealt first and evenly, and saturates each by itself; nothing is exchanged between components, components with equal canonical pattern are solved once,
and one pass answers all.  Only what a unit leaves behind when it exceeds its budget goes on to waves.  ``replicated`` keeps one host, the whole
canonical graph, on every worker, and works in waves.

The state between waves is a table of rows (host, kind, rank, payload): units, class facts and parked matches.  A wave takes the next units in rank
order, by a histogram of ranks, deals them by hash to several tasks a worker (the scheduler hands the next one to whichever slot is
free), gives every task the facts, and writes what comes back: new facts (the unions a task made), parked matches, leftovers of split
units and flags.  Classes only grow, so facts of retried or repeated tasks do no harm and a wave may use facts of the wave before.

The first flag, a conflict or a derived goal, reaches the coordinator with the end of its task and cancels the running job.  Counters travel as accumulators: they are
measures, a repeated task may count twice; answers never depend on them.
"""

from __future__ import annotations

import json
import pickle
import time
import uuid
import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark import AccumulatorParam, InheritableThread
from pyspark.sql import DataFrame, SparkSession, functions as F

from ..functions.rules import WILDCARD, Literal, Rule, canonical_code, desugar
from ..operators.canonical import HostGraph, canonical_host, populate, rule_host
from ..operators.kernel import Budget, Classes, Conflict, Host, Reached, Saturator, Stats, matches
from ..operators.reason import Verdict, dead_branch, prefix_tree, shared_matches
from ..operators.simulation import may_match
from .planner import plan_pattern
from .schedule import Unit, label_counts, make_units, rank_rules, rank_units
from .staging import Staged

BROADCAST_LIMIT = 512 << 20
_STATE = "host string, kind string, rank int, cost double, payload string"
_COLUMNS = ["host", "kind", "rank", "cost", "payload"]


@dataclass
class Options:
    """``tasks_per_worker``: tasks for each slot, so that a free slot finds the next one. ``batch``: units a task in the first wave. ``unit_level``: up to so many
    units the dependencies of units order the queue, beyond it those of rules; the order never changes an answer. ``model``: whether a satisfiable verdict brings its model."""

    workers: int = 4
    pipelined: bool = True
    splitting: bool = True
    ordered: bool = True
    share: bool = False
    mode: str = "auto"
    budget: Budget | None = None
    batch: int = 64
    simulate: bool = True
    dedup_hosts: bool = True
    exclude_self: bool = False  # a host is not matched by the rule that it comes from
    tasks_per_worker: int = 4
    unit_level: int = 2000
    model: bool = False

    def limit(self) -> Budget | None:
        return (self.budget or Budget()) if self.splitting else None

    def tasks(self) -> int:
        return max(1, self.workers) * max(1, self.tasks_per_worker)


@dataclass
class _Problem:
    """What every task needs: rules, plans and the hosts by name."""

    rules: dict[str, Rule]
    hosts: dict[str, HostGraph]
    goals: dict[str, tuple[tuple[Literal, ...], dict[str, int]]]
    options: Options

    def plans(self, host: str) -> dict:
        built = self.__dict__.setdefault("_plans", {})
        if host not in built:
            if len(built) > 256:
                built.clear()
            graph = self.hosts[host].host()
            built[host] = (graph, _Plans(self.rules, label_counts(graph)))
        return built[host]

    def ranks(self) -> dict[str, int]:
        if "_ranks" not in self.__dict__:
            self._ranks = rank_rules(list(self.rules.values()))
        return self._ranks

    def candidates(self, host: Host) -> list[Rule]:
        """Rules whose fully labelled edge types all occur in the host."""
        if "_signatures" not in self.__dict__:
            self._signatures: dict[frozenset, list[Rule]] = {}
            for r in self.rules.values():
                label = dict(r.pattern.vars)
                types = {(label[s], e, label[d]) for s, d, e in r.pattern.edges}
                self._signatures.setdefault(frozenset(t for t in types if WILDCARD not in t), []).append(r)
        have = {(host.label[s], e, host.label[d]) for s, d, e in host.edges}
        return [r for types, rules in self._signatures.items() if types <= have for r in rules]


class _Plans(dict):
    """Plans of rules for one host, made when asked for."""

    def __init__(self, rules: dict[str, Rule], counts: dict[str, int]):
        super().__init__()
        self.rules, self.counts = rules, counts

    def __missing__(self, rule_id: str):
        plan = self[rule_id] = plan_pattern(self.rules[rule_id].pattern, self.counts)
        return plan


class _Lists(AccumulatorParam):
    def zero(self, value):
        return []

    def addInPlace(self, a, b):
        a.extend(b)
        return a


class _Notes:
    """What tasks report besides rows: flags, counters, and how many rows of each kind and rank they leave."""

    def __init__(self, spark: SparkSession):
        self._spark = spark
        self.reset()

    def reset(self) -> None:
        self.lists = {k: self._spark.sparkContext.accumulator([], _Lists()) for k in ("flags", "stats", "left")}

    def __getitem__(self, key: str) -> list:
        return self.lists[key].value


def _solve(problem: _Problem, name: str, facts: list, parked: list, units: list[tuple[str, tuple]], whole: bool) -> tuple[list[tuple], tuple | None, Stats]:
    """Rows to send back, the flag and the counters of one host's share of work. ``whole``: nobody else works on the host, so rows are kept only for leftovers."""
    began = time.monotonic()
    host, plans = problem.plans(name)
    options, goal = problem.options, problem.goals.get(name)
    saturator = Saturator(goal, keep_trace=False)
    leftovers: list[tuple[str, tuple[int, ...]]] = []
    flag, before, terms = None, 0, 0
    try:
        saturator.merge(facts)
        before, terms = len(saturator.classes.log), len(saturator.classes.parent)
        saturator.queue.extend((problem.rules[r], b) for r, b in parked)
        saturator.drain()
        saturator.stats.units += len(units)
        if options.share:
            asked: dict[str, set] = {}
            for rule_id, binding in units:
                asked.setdefault(rule_id, set()).add(tuple(binding))
            found = shared_matches(host, prefix_tree([problem.rules[k] for k in asked], plans), saturator.stats, asked, options.limit(), leftovers)
            for rule, binding in found if options.pipelined else list(found):
                saturator.offer(rule, binding)
        else:
            for rule_id, start in units:
                rule, plan, rest = problem.rules[rule_id], plans[rule_id], []
                prune = dead_branch(rule, plan, saturator) if options.pipelined else None
                found = matches(host, plan, tuple(start), prune=prune, budget=options.limit(), leftovers=rest, stats=saturator.stats)
                for row in found if options.pipelined else list(found):
                    saturator.offer(rule, plan.binding(row))
                leftovers += [(rule_id, x) for x in rest]
    except Conflict:
        a, b, x, y = saturator.classes.conflict
        flag = ("conflict", [list(a), list(b), x, y])
    except Reached:
        flag = ("derived", None)
    rows: list[tuple] = []
    new = saturator.classes.log[before:]
    if flag is not None:
        rows.append((name, "flag", 0, 0.0, json.dumps(flag)))
    elif leftovers or not whole or options.model:
        exists = [m for m in saturator.classes.parent if m[0] != "=" and len(saturator.classes.members[saturator.classes.find(m)]) == 1]
        rows += [(name, "fact", 0, 0.0, json.dumps([list(a), list(b)])) for a, b in [*new, *((m, m) for m in exists)]]
    if flag is None and (leftovers or not whole):
        waiting = {(r.rule_id, json.dumps(b, sort_keys=True)) for w in saturator.parked.values() for r, b in w}
        rows += [(name, "parked", 0, 0.0, json.dumps([r, json.loads(b)])) for r, b in sorted(waiting)]
        rows += [(name, "unit", -1, 0.0, json.dumps([r, list(x)])) for r, x in leftovers]
    stats = saturator.stats
    stats.deltas = len(new) + len(saturator.classes.parent) - terms  # a term that now exists is news, too
    stats.bytes = sum(len(r[4]) for r in rows)
    stats.per_task_seconds.append(time.monotonic() - began)
    return rows, flag, stats


def _frame(rows: list[tuple]) -> pd.DataFrame:
    return pd.DataFrame(rows, columns=_COLUMNS)


def _report(lists: dict, rows: list[tuple], flags: list, stats: Stats) -> None:
    tally: dict[tuple[str, int], int] = {}
    for r in rows:
        tally[r[1], r[2]] = tally.get((r[1], r[2]), 0) + 1
    lists["left"].add([(k, rank, n) for (k, rank), n in tally.items()])
    lists["stats"].add([vars(stats)])
    if flags:
        lists["flags"].add(flags)


def _units_of(problem: _Problem, name: str, seed: Classes | None) -> list[Unit]:
    """Units of one host in queue order: of many small hosts, a rule with all its pivots; of one large host, a rule and a pivot vector."""
    host, plans = problem.plans(name)
    rules = list(problem.rules.values())
    if problem.options.simulate:
        rules = [r for r in problem.candidates(host) if may_match(r.pattern, host)]
    if problem.options.exclude_self:
        rules = [r for r in rules if r.rule_id != name]
    if len(problem.hosts) > 1:
        rank = problem.ranks() if problem.options.ordered else {}
        return sorted((Unit(r.rule_id, (), rank.get(r.rule_id, 0), r.pattern.size()) for r in rules), key=lambda u: (u.rank, u.cost)) if problem.options.ordered else [
            Unit(r.rule_id, ()) for r in rules]
    units = make_units(rules, host, plans)
    if not problem.options.ordered:
        return [Unit(u.rule_id, u.binding) for u in units]
    return rank_units(rules, units, host, plans, seed, unit_level=len(units) <= problem.options.unit_level)


def _one_pass(spark: SparkSession, shipped, seeded, problem: _Problem, lists: dict, stop_all: bool) -> DataFrame:
    """All hosts, dealt to tasks by size; a task ends at its first flag if that ends everything."""
    tasks = min(problem.options.tasks(), len(problem.hosts))
    size = {n: len(h.nodes) + len(h.edges) for n, h in problem.hosts.items()}
    order = sorted(problem.hosts, key=lambda n: (-size[n], n))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        p, seeds = shipped.value, seeded.value
        for pdf in batches:
            for number in pdf["id"]:
                rows, flags, total, began = [], [], Stats(), time.monotonic()
                for name in order[int(number)::tasks]:
                    seed = seeds.get(name)
                    facts = [*seed.log, *((m, m) for m in seed.parent if m[0] != "=")] if seed else []
                    sent, flag, stats = _solve(p, name, facts, [], [(u.rule_id, u.binding) for u in _units_of(p, name, seed)], True)
                    rows += sent
                    total.add(stats)
                    if flag is not None:
                        flags.append((name, flag))
                        if stop_all:
                            break
                total.per_task_seconds = [time.monotonic() - began]
                _report(lists, rows, flags if stop_all else [], total)
                yield _frame(rows)

    return spark.range(0, tasks, 1, tasks).mapInPandas(run, _STATE)


def _wave(spark: SparkSession, shipped, state: DataFrame, facts: DataFrame, lists: dict, tasks: int, stop_all: bool) -> DataFrame:
    """One wave: units and parked matches of ``state`` go to tasks by their hash, each with the facts of its hosts."""
    slot = F.pmod(F.xxhash64("host", "payload"), F.lit(tasks)).cast("int")
    work = state.distinct().withColumn("slot", slot)
    busy = work.select("host", "slot").distinct()
    rows = work.unionByName(facts.distinct().join(busy, "host")).withColumn("slot", F.col("slot"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = [b for b in batches if len(b)]
        if not parts:
            return
        p, rows, flags, total, began = shipped.value, [], [], Stats(), time.monotonic()
        for name, own in pd.concat(parts).groupby("host"):
            read = lambda kind, own=own: [json.loads(x) for x in own.loc[own["kind"] == kind, "payload"]]
            units = [json.loads(x) for x in own[own["kind"] == "unit"].sort_values(["rank", "cost", "payload"], ascending=[True, False, True])["payload"]]
            sent, flag, stats = _solve(p, name, [(tuple(a), tuple(b)) for a, b in read("fact")], read("parked"), [(r, tuple(b)) for r, b in units], False)
            stats.bytes += int(own["payload"].str.len().sum())
            rows += sent
            total.add(stats)
            if flag is not None:
                flags.append((name, flag))
        total.per_task_seconds = [time.monotonic() - began]
        _report(lists, rows, flags if stop_all else [], total)
        yield _frame(rows)

    return rows.repartitionById(tasks, "slot").drop("slot").mapInPandas(run, _STATE)


def _stage(spark: SparkSession, df: DataFrame, name: str, stop: Callable[[], bool]) -> Staged | None:
    """``df`` staged; none if ``stop`` turned true on the way, which cancels the job."""
    tag, result, context = f"rules-{uuid.uuid4().hex}", [], spark.sparkContext

    def work() -> None:
        context.addJobTag(tag)
        try:
            result.append(Staged(df, name))
        except Exception as error:
            result.append(error)
        finally:
            context.removeJobTag(tag)

    thread = InheritableThread(target=work)
    thread.start()
    while thread.is_alive():
        thread.join(0.05)
        if thread.is_alive() and stop():
            context.cancelJobsWithTag(tag)
            thread.join()
    if isinstance(result[0], Staged):
        return result[0]
    if stop():
        return None
    raise result[0]


def _run(spark: SparkSession, problem: _Problem, seeds: dict[str, Classes], stop_all: bool) -> tuple[dict[str, tuple], DataFrame | None, Stats]:
    """Flags by host, the table of class facts and counters. ``stop_all``: the first flag ends everything; else a host stops by itself."""
    o = problem.options
    size = len(zlib.compress(pickle.dumps((problem, seeds)), 1))
    if size > BROADCAST_LIMIT:
        raise ValueError(f"rules and hosts of {size} bytes exceed the broadcast limit; use saturate_rule_table")
    shipped, seeded = spark.sparkContext.broadcast(problem), spark.sparkContext.broadcast(seeds)
    notes, total, many = _Notes(spark), Stats(), len(problem.hosts) > 1
    stop = lambda: stop_all and bool(notes["flags"])
    tasks, take = o.tasks(), o.tasks() * o.batch
    flags: list[tuple[str, tuple]] = []
    if many:
        total.waves = 1
        state = _stage(spark, _one_pass(spark, shipped, seeded, problem, notes.lists, stop_all), "hosts", stop)
    else:
        name = next(iter(problem.hosts))
        start = [(name, "unit", u.rank, u.cost, json.dumps([u.rule_id, list(u.binding)])) for u in _units_of(problem, name, seeds.get(name))]
        for h, c in seeds.items():
            start += [(h, "fact", 0, 0.0, json.dumps([list(a), list(b)])) for a, b in [*c.log, *((m, m) for m in c.parent if m[0] != "=")]]
        state = Staged(spark.createDataFrame(start, _STATE), "units")
        left = {}
        for r in start:
            left[r[1], r[2]] = left.get((r[1], r[2]), 0) + 1
    while True:
        if many or total.waves:
            for one in notes["stats"]:
                total.add(Stats(**one))
            flags += notes["flags"]
            left = {}
            for kind, rank, n in notes["left"]:
                left[kind, rank] = left.get((kind, rank), 0) + n
            if state is None or (stop_all and flags):
                break
            if not many:
                left = {k: left.get(k, 0) + held.get(k, 0) for k in {*left, *held}}
            grown = sum(one["deltas"] for one in notes["stats"])
            units_left = any(k == "unit" and n for (k, _), n in left.items())
            if not units_left and (not grown or (many and total.waves == 1)):
                break  # otherwise facts of different tasks still have to meet, for a conflict or to wake parked matches
        notes.reset()
        facts = state.df.where("kind = 'fact'")
        rest = state.df.where("kind in ('unit', 'parked')").unionByName(facts.select("host").distinct().select(
            "host", F.lit("merge").alias("kind"), F.lit(0).alias("rank"), F.lit(0.0).alias("cost"), F.lit("").alias("payload")))  # one task a host merges its facts
        if not stop_all:  # hosts that are decided
            done = state.df.where("kind = 'flag'").select("host").distinct()
            rest, facts = rest.join(done, "host", "left_anti"), facts.join(done, "host", "left_anti")
        later, held = None, {}
        ranks = sorted((rank, n) for (k, rank), n in left.items() if k == "unit" and n)
        if o.ordered and stop_all and sum(n for _, n in ranks) > take:
            spent, cut = 0, ranks[0][0]
            for rank, n in ranks:  # whole ranks, so no total order is needed
                if spent and spent + n > take:
                    break
                spent, cut = spent + n, rank
            held = {("unit", rank): n for rank, n in ranks if rank > cut}
            later = rest.where((F.col("kind") == "unit") & (F.col("rank") > cut))
            rest = rest.where((F.col("kind") != "unit") | (F.col("rank") <= cut))
        out = _wave(spark, shipped, rest, facts, notes.lists, tasks, stop_all).unionByName(facts.distinct())
        if later is not None:
            out = out.unionByName(later)
        if not stop_all:
            out = out.unionByName(state.df.where("kind = 'flag'"))
        total.waves += 1
        take *= 4
        new = _stage(spark, out, "wave", stop)
        state.drop()
        state = new
    if not stop_all and state is not None:
        flags = [(r["host"], tuple(json.loads(r["payload"]))) for r in state.df.where("kind = 'flag'").toLocalIterator()]  # an answer a host
    facts = state.df.where("kind = 'fact'").select("host", "payload") if state is not None else None
    out_flags: dict[str, tuple] = {}
    for h, f in sorted(flags):
        out_flags.setdefault(h, tuple(f))
    return out_flags, facts, total


def _classes(facts: DataFrame) -> dict[str, Classes]:
    """Classes by host; for models, which have the size of the rules."""
    out: dict[str, Classes] = {}
    for r in facts.toLocalIterator():
        a, b = json.loads(r["payload"])
        out.setdefault(r["host"], Classes()).union(tuple(a), tuple(b))
    return out


def _options(options: dict) -> Options:
    o = Options(**options)
    if o.mode not in ("auto", "replicated", "by_host"):
        raise ValueError(f"unknown mode {o.mode}")
    return o


def check_sat_parallel(spark: SparkSession, rules: list[Rule], **options) -> Verdict:
    """Parallel satisfiability; options are the fields of ``Options``."""
    began = time.monotonic()
    o = _options(options)
    rules = [desugar(r) for r in rules]
    if not rules:
        return Verdict("satisfiability", True, "none", model=populate(canonical_host([]), Classes()) if o.model else None)
    connected = all(r.connected() for r in rules)
    by_host = o.mode == "by_host" or (o.mode == "auto" and connected)
    if by_host and not connected:
        raise ValueError("disconnected patterns need the replicated mode")
    twins: dict[str, str] = {}
    if by_host:
        first: dict[str, str] = {}
        hosts = {}
        for i, r in enumerate(rules):
            code = canonical_code(r.pattern) if o.dedup_hosts and not o.model else r.rule_id
            twins[r.rule_id] = first.setdefault(code, r.rule_id)
            if first[code] == r.rule_id:
                hosts[r.rule_id] = rule_host(r, i)[0]
    else:
        hosts = {"": canonical_host(rules)}
    flags, facts, stats = _run(spark, _Problem({r.rule_id: r for r in rules}, hosts, {}, o), {}, stop_all=True)
    model = None
    if not flags and o.model:
        merged = Classes()
        for c in _classes(facts).values():
            for a, b in [*c.log, *((m, m) for m in c.parent)]:
                merged.union(a, b)
        model = populate(canonical_host(rules), merged)
    stats.seconds = time.monotonic() - began
    if flags:
        flag = next(iter(flags.values()))
        return Verdict("satisfiability", False, "conflict", tuple(map(lambda x: tuple(x) if isinstance(x, list) else x, flag[1])), stats=stats)
    return Verdict("satisfiability", True, "none", model=model, stats=stats)


def check_implied_many(spark: SparkSession, rules: list[Rule], phis: list[Rule], **options) -> dict[str, Verdict]:
    """Implication of many rules in one job: a host is a rule to be decided; hosts exchange nothing."""
    began = time.monotonic()
    o = _options({"mode": "by_host", **options})
    rules, phis = [desugar(r) for r in rules], [desugar(p) for p in phis]
    out: dict[str, Verdict] = {}
    hosts, goals, seeds = {}, {}, {}
    for i, p in enumerate(phis):
        graph, identity = rule_host(p, i)
        s = Saturator((p.consequence, identity))
        try:
            s.seed(p.premise, identity)
            hosts[p.rule_id], goals[p.rule_id], seeds[p.rule_id] = graph, (p.consequence, identity), s.classes
        except Conflict:
            out[p.rule_id] = Verdict("implication", True, "start_conflict", s.classes.conflict)
        except Reached:
            out[p.rule_id] = Verdict("implication", True, "start_derived")
    if hosts and rules:
        flags, _, stats = _run(spark, _Problem({r.rule_id: r for r in rules}, hosts, goals, o), seeds, stop_all=len(hosts) == 1)
    else:
        flags, stats = {}, Stats()
    stats.seconds = time.monotonic() - began
    for h in hosts:
        reason = flags[h][0] if h in flags else "none"
        out[h] = Verdict("implication", reason != "none", reason, stats=stats)
    return out


def check_implied_parallel(spark: SparkSession, rules: list[Rule], phi: Rule, **options) -> Verdict:
    """Parallel implication; the host is one pattern, whose units are dealt to all workers."""
    return check_implied_many(spark, rules, [phi], **{"mode": "replicated", **options})[phi.rule_id]


def minimize_parallel(spark: SparkSession, rules: list[Rule], **options) -> list[Rule]:
    """Redundancy removal: candidates by one bulk job that tests each rule against all others, then sequential confirmation, because
    removals interact."""
    from ..operators.reason import minimize

    found = check_implied_many(spark, rules, rules, exclude_self=True, **options)
    return minimize(rules, {k for k, v in found.items() if v.answer})


def signature_pairs(rules_df: DataFrame) -> DataFrame:
    """(rule_id, host) pairs whose node labels and edge types allow a match, for rule tables of any size.

    A host has the types of its edges and the labels of its nodes, each also with any part generalised to the wildcard; a rule needs those of its
    pattern, where the wildcard stands for any.  Pairs come from an equi-join on the rule's rarest need and are checked by set difference; only
    a rule of one unlabelled node meets every host, which is what it matches.
    """
    typed = rules_df.select("rule_id", F.col("pattern.vars").alias("vars"), F.explode_outer("pattern.edges").alias("e")).select(
        "rule_id", F.expr("filter(vars, v -> v.var = e.src_var)[0].label").alias("a"), F.col("e.label").alias("l"), F.expr("filter(vars, v -> v.var = e.dst_var)[0].label").alias("b")).where("l is not null")
    labels = rules_df.select("rule_id", F.explode("pattern.vars.label").alias("a"))
    any_ = lambda c: F.when(F.col(c) == WILDCARD, F.lit("*")).otherwise(F.concat(F.lit("="), c))
    either = lambda c: F.array(F.lit("*"), F.concat(F.lit("="), c))
    has = typed.select(F.col("rule_id").alias("host"), F.explode(either("a")).alias("a"), "l", "b").select("host", "a", F.explode(either("l")).alias("l"), "b").select(
        "host", "a", "l", F.explode(either("b")).alias("b")).select("host", F.concat_ws("\x1f", "a", "l", "b").alias("type")).unionByName(
        labels.select(F.col("rule_id").alias("host"), F.explode(either("a")).alias("type"))).distinct()
    need = typed.select("rule_id", F.concat_ws("\x1f", any_("a"), any_("l"), any_("b")).alias("type")).unionByName(labels.select("rule_id", any_("a").alias("type"))).distinct()
    count = has.groupBy("type").agg(F.count("*").alias("n"))
    rarest = need.join(count, "type", "left").groupBy("rule_id").agg(F.min_by("type", F.struct(F.coalesce("n", F.lit(0)), "type")).alias("key"), F.collect_set("type").alias("need"))
    types_ = has.groupBy("host").agg(F.collect_set("type").alias("have"))
    return rarest.join(has, F.col("key") == F.col("type")).join(types_, "host").where(F.size(F.array_except("need", "have")) == 0).select("rule_id", "host")


def saturate_rule_table(rules_df: DataFrame, chunk: int = 256) -> DataFrame:
    """(host, satisfiable) of every component of a rule table too large to broadcast; a host is a rule's pattern.

    A host's rules are cut into chunks of about ``chunk``; a task takes one chunk with the facts of its host and sends back what it adds, until no chunk adds anything.  So no
    task holds all rules of a hot host.  Disconnected patterns reach across components: then all hosts are solved as one, the union of the different patterns, whose size is
    checked, and get one verdict.
    """
    from ..functions.rules import RULE_SCHEMA, rule_from_dict

    spark = rules_df.sparkSession
    parse = lambda t: desugar(rule_from_dict(json.loads(t)))
    slim = rules_df.select("rule_id", F.to_json(F.struct(*[f.name for f in RULE_SCHEMA.fields])).alias("rule"))

    def coded(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rules = [parse(t) for t in pdf["rule"]]
            yield pd.DataFrame({"rule_id": pdf["rule_id"], "code": [canonical_code(r.pattern) for r in rules], "rule": pdf["rule"], "connected": [r.connected() for r in rules]})

    coded_ = Staged(slim.mapInPandas(coded, "rule_id string, code string, rule string, connected boolean"), "coded-rules")
    joint = None
    if not coded_.df.where("not connected").isEmpty():
        patterns = coded_.df.groupBy("code").agg(F.min("rule").alias("rule"))
        size = patterns.agg(F.sum(F.octet_length("rule")).alias("b")).first()["b"]
        if size > BROADCAST_LIMIT:
            raise ValueError(f"disconnected rules join patterns of {size} bytes, more than the broadcast limit")
        joint = spark.sparkContext.broadcast(canonical_host([parse(r["rule"]) for r in patterns.orderBy("code").toLocalIterator()]))
        pairs = coded_.df.select("rule_id", F.lit("").alias("host"), "rule", F.lit(None).cast("string").alias("host_rule"))
    else:  # equal patterns are one host
        same = coded_.df.groupBy("code").agg(F.min("rule_id").alias("host"), F.min_by("rule", "rule_id").alias("host_rule"))
        pairs = signature_pairs(rules_df).join(same.select("host", "host_rule"), "host").join(coded_.df.select("rule_id", "rule"), "rule_id")
    counts = pairs.groupBy("host").agg(F.ceil(F.count("*") / chunk).cast("int").alias("chunks"))
    dealt = Staged(pairs.join(counts, "host").withColumn("slot", F.pmod(F.xxhash64("rule_id"), F.col("chunks")).cast("int")).select("host", "host_rule", "chunks", "slot", "rule"), "chunks")

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        from ..operators.reason import saturate

        rules = sorted(set(pdf["rule"].dropna()))
        name, saturator, before = pdf["host"].iloc[0], Saturator(keep_trace=False), 0
        graph = joint.value if joint is not None else rule_host(parse(pdf["host_rule"].dropna().iloc[0]))[0]
        out = []
        try:
            saturator.merge([(tuple(a), tuple(b)) for a, b in map(json.loads, pdf["fact"].dropna())])
            before = len(saturator.classes.log)
            known = set(saturator.classes.parent)
            saturate(graph.host(), [parse(t) for t in rules], saturator)
            if pdf["chunks"].max() > 1:
                out = [json.dumps([list(a), list(b)]) for a, b in saturator.classes.log[before:]]
                out += [json.dumps([list(m), list(m)]) for m in saturator.classes.parent if m not in known and m[0] != "="]
            fine = True
        except Conflict:
            fine = False
        return pd.DataFrame({"host": name, "satisfiable": [fine, *[None] * len(out)], "fact": [None, *out]})

    schema = "host string, satisfiable boolean, fact string"
    empty = spark.createDataFrame([], "host string, fact string")
    facts, verdicts, busy = empty, None, dealt.df
    while True:
        # each chunk gets the facts of its host
        told = busy.select("host", "slot", "chunks").distinct().join(facts, "host").select("host", F.lit(None).cast("string").alias("host_rule"), "chunks", "slot", F.lit(None).cast("string").alias("rule"), "fact")
        rows = busy.withColumn("fact", F.lit(None).cast("string")).unionByName(told)
        found = Staged(rows.groupBy("host", "slot").applyInPandas(solve, schema), "chunk-results")
        mine = found.df.where("satisfiable is not null").groupBy("host").agg(F.bool_and("satisfiable").alias("satisfiable"))
        verdicts = mine if verdicts is None else verdicts.unionByName(mine)
        news = found.df.where("fact is not null").select("host", "fact").distinct().join(mine.where("satisfiable"), "host", "left_semi")
        facts = Staged(facts.unionByName(news).distinct(), "chunk-facts").df
        todo = news.select("host").distinct()
        if todo.isEmpty():
            break
        busy = dealt.df.join(todo, "host", "left_semi")
    answer = verdicts.groupBy("host").agg(F.bool_and("satisfiable").alias("satisfiable"))
    if joint is not None:
        return coded_.df.select(F.col("rule_id").alias("host")).crossJoin(F.broadcast(answer.select("satisfiable")))  # one row
    named = coded_.df.select(F.col("rule_id").alias("of"), "code").join(coded_.df.groupBy("code").agg(F.min("rule_id").alias("host")), "code")
    return named.join(answer, "host", "left").select(F.col("of").alias("host"), F.coalesce("satisfiable", F.lit(True)).alias("satisfiable"))


__all__ = ["Options", "check_sat_parallel", "check_implied_parallel", "check_implied_many", "saturate_rule_table", "signature_pairs", "Host"]
