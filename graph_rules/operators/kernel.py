"""Saturation of one host graph over plain integers; no Spark import, so it runs on the driver and inside tasks alike.

A term is (node, attribute).  Classes of equal terms and constants live in a union-find; a constant is a
vertex of its own, so equal constants join classes by themselves.  Matches are enumerated by
backtracking from pinned variables; each is tested at once: premise holds -> consequence is
forced, premise open -> the match is parked under the terms of its first open literal, premise dead -> it is
dropped.  Any change of a class (not only a new constant) wakes what is parked under its terms.
"""

from __future__ import annotations

import time
from collections import defaultdict, deque
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

from ..functions.rules import WILDCARD, Literal, Rule
from ..plans.planner import PatternPlan, Step

Term = tuple[int, str]


class Classes:
    """Union-find over terms ``(node, attr)`` and constants ``("=", text)``."""

    def __init__(self) -> None:
        self.parent: dict = {}
        self.const: dict = {}
        self.members: dict = {}
        self.conflict: tuple | None = None
        self.log: list[tuple] = []

    def find(self, x):
        parent = self.parent
        if x not in parent:
            return None
        top = x
        while parent[top] != top:
            top = parent[top]
        while parent[x] != top:
            parent[x], x = top, parent[x]
        return top

    def add(self, x) -> None:
        if x not in self.parent:
            self.parent[x] = x
            self.members[x] = [x]
            if x[0] == "=":
                self.const[x] = x[1]

    def union(self, a, b) -> list:
        """Members whose class changed; sets ``conflict`` when two constants meet."""
        fresh = [x for x in (a, b) if x not in self.parent]
        self.add(a)
        self.add(b)
        ra, rb = self.find(a), self.find(b)
        if ra == rb:
            return fresh
        self.log.append((a, b))
        ca, cb = self.const.get(ra), self.const.get(rb)
        if ca is not None and cb is not None and ca != cb and self.conflict is None:
            self.conflict = (a, b, ca, cb)
        if len(self.members[ra]) < len(self.members[rb]):
            ra, rb = rb, ra
        changed = self.members[ra] + self.members[rb]
        self.parent[rb] = ra
        self.members[ra] = self.members[ra] + self.members.pop(rb)
        if cb is not None or ca is not None:
            self.const[ra] = ca if ca is not None else cb
        return changed

    def value(self, x) -> str | None:
        r = self.find(x)
        return None if r is None else self.const.get(r)

    def sides(self, literal: Literal, binding: dict[str, int]) -> tuple:
        left = (binding[literal.lvar], literal.lattr)
        right = ("=", literal.const) if literal.kind == "const" else (binding[literal.rvar], literal.rattr)
        return left, right

    def state(self, literal: Literal, binding: dict[str, int]) -> bool | None:
        """True: holds. False: can only hold with a conflict. None: open."""
        left, right = self.sides(literal, binding)
        a = self.find(left)
        if literal.kind == "const":
            value = None if a is None else self.const.get(a)
            return None if value is None else value == right[1]
        b = self.find(right)
        if a is None or b is None:
            return None
        if a == b:
            return True
        ca, cb = self.const.get(a), self.const.get(b)
        return False if ca is not None and cb is not None and ca != cb else None

    def groups(self) -> dict:
        """Root -> (terms, constant or None)."""
        return {r: (sorted(x for x in m if x[0] != "="), self.const.get(r)) for r, m in self.members.items()}


class Host:
    """A small labelled graph with adjacency by (node, edge label) in both directions."""

    def __init__(self, nodes: Iterable[tuple[int, str]], edges: Iterable[tuple[int, int, str]]):
        self.label = dict(nodes)
        self.by_label: dict[str, list[int]] = defaultdict(list)
        for n, x in self.label.items():
            self.by_label[x].append(n)
        self.out: dict[tuple[int, str], list[int]] = defaultdict(list)
        self.into: dict[tuple[int, str], list[int]] = defaultdict(list)
        self.all_out: dict[int, set[int]] = defaultdict(set)
        self.all_into: dict[int, set[int]] = defaultdict(set)
        self.edges: set[tuple[int, int, str]] = set()
        self.pairs: set[tuple[int, int]] = set()
        for s, d, e in edges:
            if (s, d, e) in self.edges:
                continue
            self.edges.add((s, d, e))
            self.pairs.add((s, d))
            self.out[s, e].append(d)
            self.into[d, e].append(s)
            self.all_out[s].add(d)
            self.all_into[d].add(s)

    def nodes(self, label: str) -> list[int]:
        return list(self.label) if label == WILDCARD else self.by_label.get(label, [])

    def fits(self, node: int, label: str) -> bool:
        return label == WILDCARD or self.label[node] == label

    def step(self, node: int, label: str, forward: bool) -> Iterable[int]:
        if label == WILDCARD:
            return sorted((self.all_out if forward else self.all_into).get(node, ()))
        return (self.out if forward else self.into).get((node, label), ())

    def has(self, s: int, d: int, label: str) -> bool:
        return (s, d) in self.pairs if label == WILDCARD else (s, d, label) in self.edges


@dataclass
class Budget:
    """Limit of a unit before its untried siblings go back to the queue."""

    seconds: float | None = 2.0
    steps: int | None = None
    at: str = "last"

    def over(self, began: float, steps: int) -> bool:
        return (self.steps is not None and steps > self.steps) or (self.seconds is not None and time.monotonic() - began > self.seconds)


@dataclass
class Stats:
    units: int = 0
    splits: int = 0
    steps: int = 0
    matches: int = 0
    enforced: int = 0
    parked: int = 0
    wakes: int = 0
    dead: int = 0
    deltas: int = 0
    bytes: int = 0
    waves: int = 0
    seconds: float = 0.0
    per_task_seconds: list[float] = field(default_factory=list)

    def add(self, other: Stats) -> None:
        for k, v in vars(other).items():
            if k in ("seconds", "waves"):
                continue
            setattr(self, k, getattr(self, k) + v)


def matches(host: Host, plan: PatternPlan, bound: tuple[int, ...] = (), injective: bool = False, prune=None,
            budget: Budget | None = None, leftovers: list | None = None, stats: Stats | None = None) -> Iterator[tuple[int, ...]]:
    """Bindings (in plan order) that extend ``bound``.

    ``prune(depth, binding)`` may cut a branch.  Over ``budget``, untried siblings are appended to ``leftovers`` as longer bindings and the current
    branch goes on, so matches of the rest and of the leftovers are disjoint and complete.
    """
    steps: tuple[Step, ...] = plan.steps
    n = len(steps)

    def candidates(depth: int, binding: list[int]) -> Iterator[int]:
        s = steps[depth]
        pool = host.nodes(s.label) if s.anchor is None else host.step(binding[s.anchor], s.edge, s.forward)
        for c in pool:
            if s.anchor is not None and not host.fits(c, s.label):
                continue
            if injective and c in binding:
                continue
            if all(host.has(c if a == depth else binding[a], c if b == depth else binding[b], e) for a, b, e in s.checks):
                yield c

    binding = list(bound)
    for depth, c in enumerate(bound):
        s = steps[depth]
        if c not in host.label or not host.fits(c, s.label):
            return
        if s.anchor is not None and c not in host.step(bound[s.anchor], s.edge, s.forward):
            return
        if not all(host.has(bound[a], bound[b], e) for a, b, e in s.checks):
            return
        if injective and c in bound[:depth]:
            return
    if prune is not None and bound and prune(len(bound), binding):
        return
    if len(binding) == n:
        yield tuple(binding)
        return
    began, spent = time.monotonic(), 0
    stack: list[Iterator[int]] = [candidates(len(binding), binding)]
    base = len(binding)
    while stack:
        c = next(stack[-1], None)
        if c is None:
            stack.pop()
            if stack:
                binding.pop()
            continue
        spent += 1
        if stats is not None:
            stats.steps += 1
        binding.append(c)
        if budget is not None and leftovers is not None and budget.over(began, spent):
            order = range(len(stack)) if budget.at == "shallow" else range(len(stack) - 1, -1, -1)
            for level in order:
                prefix = tuple(binding[: base + level])
                rest = [(*prefix, x) for x in stack[level]]
                if rest:
                    leftovers.extend(rest)
                    if stats is not None:
                        stats.splits += len(rest)
                    break
            began, spent = time.monotonic(), 0
        if prune is not None and prune(len(binding), binding):
            binding.pop()
            continue
        if len(binding) == n:
            yield tuple(binding)
            binding.pop()
        else:
            stack.append(candidates(len(binding), binding))


class Conflict(Exception):
    """Two constants met in one class."""


class Reached(Exception):
    """The goal literals became derivable."""


class Saturator:
    """Classes, parked matches and the enforcement trace of one host."""

    def __init__(self, goal: tuple[tuple[Literal, ...], dict[str, int]] | None = None, keep_trace: bool = True, stop: bool = True):
        self.classes = Classes()
        self.parked: dict[Term, list] = defaultdict(list)
        self.goal, self.keep_trace, self.stop = goal, keep_trace, stop
        self.trace: list[tuple[str, tuple, Literal]] = []
        self.stats = Stats()
        self.queue: deque = deque()
        self.steps: list[tuple[str, dict, Literal]] = []

    def seed(self, literals: Iterable[Literal], binding: dict[str, int]) -> None:
        """Start classes, e.g. a premise; raises if this decides the question."""
        for x in literals:
            self._changed(self.classes.union(*self.classes.sides(x, binding)))
        self._decide()

    def merge(self, pairs: Iterable[tuple]) -> None:
        """Class facts found elsewhere."""
        for a, b in pairs:
            self._changed(self.classes.union(tuple(a), tuple(b)))
        self._decide()
        self.drain()

    def _decide(self) -> None:
        if self.stop and self.classes.conflict is not None:
            raise Conflict
        if self.stop and self.goal is not None and all(self.classes.state(x, self.goal[1]) is True for x in self.goal[0]):
            raise Reached

    def _changed(self, members: list) -> None:
        for m in members:
            if m in self.parked:
                woken = self.parked.pop(m)
                self.stats.wakes += len(woken)
                self.queue.extend(woken)

    def offer(self, rule: Rule, binding: dict[str, int]) -> None:
        """A new match."""
        self.stats.matches += 1
        self.queue.append((rule, binding))
        self.drain()

    def drain(self) -> None:
        while self.queue:
            self._try(*self.queue.popleft())

    def premise(self, rule: Rule, binding: dict[str, int]) -> tuple[bool | None, Literal | None]:
        for x in rule.premise:
            s = self.classes.state(x, binding)
            if s is not True:
                return s, x
        return True, None

    def _try(self, rule: Rule, binding: dict[str, int]) -> None:
        state, literal = self.premise(rule, binding)
        if state is False:
            self.stats.dead += 1
            return
        if state is None:
            self.stats.parked += 1
            for side in self.classes.sides(literal, binding):
                if side[0] != "=":
                    self.parked[side].append((rule, binding))
            return
        for x in rule.consequence:
            if self.classes.state(x, binding) is True:
                continue
            changed = self.classes.union(*self.classes.sides(x, binding))
            self.stats.enforced += 1
            if self.keep_trace:
                self.steps.append((rule.rule_id, binding, x))
            self._changed(changed)
            self._decide()


def saturation_rounds(host: Host, found: list[tuple[Rule, dict[str, int]]], rounds: int) -> Iterator[Classes]:
    """Classes after each synchronous round: premises are judged on the round before; ends at a conflict, whose round is not given."""
    now = Classes()
    for _ in range(rounds):
        due = [x for r, b in found if all(now.state(p, b) is True for p in r.premise) for x in [(r, b)]]
        new = Classes()
        for a, b in [*now.log, *((m, m) for m in now.parent)]:
            new.union(a, b)
        for r, b in due:
            for x in r.consequence:
                new.union(*new.sides(x, b))
        if new.conflict is not None:
            return
        now = new
        yield now


def slice_trace(saturator: Saturator, rules: dict[str, Rule], wanted: set) -> list[tuple[str, dict, Literal]]:
    """Steps on which the wanted class members depend, found backwards: a step is kept if it touches a class that is needed, and then
    its premise's classes are needed, too."""
    root = saturator.classes.find
    needed = {root(x) for x in wanted if root(x) is not None}
    kept = []
    for rule_id, binding, literal in reversed(saturator.steps):
        left, right = saturator.classes.sides(literal, binding)
        if root(left) in needed or root(right) in needed:
            kept.append((rule_id, binding, literal))
            for p in rules[rule_id].premise:
                needed |= {root(s) for s in saturator.classes.sides(p, binding) if root(s) is not None}
    return kept[::-1]
