"""Rules: a pattern and an implication between literals; text and JSON forms, and the DataFrame codec.

Text form, one rule a line (``#`` starts a comment)::

    r1: x:a, y:b, x-e->y | x.A = 1, y.B = x.C => y.B = 2, false

Left of ``|`` are the nodes (``var:label``) and edges (``src-label->dst``) of the pattern, right of it premise and consequence; ``_``
is the wildcard label.  A side that contains a dot names a term (node.attribute); all else is a constant.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession, types as T

from .values import tag

WILDCARD = "_"
CLASH = "__false"


@dataclass(frozen=True, order=True)
class Literal:
    """``lvar.lattr = const`` (kind const), ``lvar.lattr = rvar.rattr`` (kind term), or ``false``."""

    kind: str
    lvar: str | None = None
    lattr: str | None = None
    rvar: str | None = None
    rattr: str | None = None
    const: str | None = None

    def attrs(self) -> set[str]:
        return {a for a in (self.lattr, self.rattr) if a is not None}

    def vars(self) -> set[str]:
        return {v for v in (self.lvar, self.rvar) if v is not None}

    def __str__(self) -> str:
        if self.kind == "false":
            return "false"
        right = self.const if self.kind == "const" else f"{self.rvar}.{self.rattr}"
        return f"{self.lvar}.{self.lattr} = {right}"


def const(var: str, attr: str, value: object) -> Literal:
    return Literal("const", var, attr, const=tag(value))


def term(var: str, attr: str, rvar: str, rattr: str) -> Literal:
    return Literal("term", var, attr, rvar, rattr)


FALSE = Literal("false")


@dataclass(frozen=True)
class Pattern:
    vars: tuple[tuple[str, str], ...]
    edges: tuple[tuple[str, str, str], ...] = ()

    def __post_init__(self) -> None:
        names = [v for v, _ in self.vars]
        if not names:
            raise ValueError("a pattern needs a node")
        if len(set(names)) != len(names):
            raise ValueError(f"a variable is declared twice in {names}")
        for s, d, _ in self.edges:
            if s not in names or d not in names:
                raise ValueError(f"edge {s}->{d} has an unknown variable")
        if len(set(self.edges)) != len(self.edges):
            raise ValueError("an edge is repeated")

    @property
    def names(self) -> list[str]:
        return [v for v, _ in self.vars]

    def label(self, var: str) -> str:
        return dict(self.vars)[var]

    def size(self) -> int:
        return len(self.vars) + len(self.edges)

    def components(self) -> list[list[str]]:
        """Variables of each weakly connected part, in order of declaration."""
        root = {v: v for v in self.names}

        def find(v: str) -> str:
            while root[v] != v:
                v = root[v]
            return v

        for s, d, _ in self.edges:
            a, b = find(s), find(d)
            if a != b:
                root[max(a, b, key=self.names.index)] = min(a, b, key=self.names.index)
        groups: dict[str, list[str]] = {}
        for v in self.names:
            groups.setdefault(find(v), []).append(v)
        return list(groups.values())


@dataclass(frozen=True)
class Rule:
    rule_id: str
    pattern: Pattern
    premise: tuple[Literal, ...] = ()
    consequence: tuple[Literal, ...] = ()

    def __post_init__(self) -> None:
        for x in (*self.premise, *self.consequence):
            if x.kind not in ("const", "term", "false"):
                raise ValueError(f"{self.rule_id}: literal kind {x.kind!r} is not supported")
            if x.kind == "false" and x in self.premise:
                raise ValueError(f"{self.rule_id}: false may only be a consequence")
            if unknown := x.vars() - set(self.pattern.names):
                raise ValueError(f"{self.rule_id}: unknown variables {sorted(unknown)}")

    def size(self) -> int:
        return self.pattern.size() + len(self.premise) + len(self.consequence)

    def connected(self) -> bool:
        return len(self.pattern.components()) == 1

    def __str__(self) -> str:
        parts = [f"{v}:{label}" for v, label in self.pattern.vars] + [f"{s}-{e}->{d}" for s, d, e in self.pattern.edges]
        return f"{self.rule_id}: {', '.join(parts)} | {', '.join(map(str, self.premise))} => {', '.join(map(str, self.consequence))}"


def rule_set_size(rules: Iterable[Rule]) -> int:
    return sum(r.size() for r in rules)


def is_trivial(rule: Rule) -> bool:
    """Whether nothing is asked: no consequence, or only literals of the premise."""
    return all(x in rule.premise and x.kind != "false" for x in rule.consequence)


def desugar(rule: Rule) -> Rule:
    """``false`` becomes two clashing constants of a reserved attribute of the first variable."""
    if FALSE not in rule.consequence:
        return rule
    v = rule.pattern.names[0]
    rest = tuple(x for x in rule.consequence if x.kind != "false")
    return replace(rule, consequence=(*rest, const(v, CLASH, "0"), const(v, CLASH, "1")))


_NODE = re.compile(r"^(\w+)\s*:\s*(\S+)$")
_EDGE = re.compile(r"^(\w+)\s*-\s*(\S+?)\s*->\s*(\w+)$")
_TERM = re.compile(r"^(\w+)\.(\w+)$")


def parse_literal(text: str) -> Literal:
    text = text.strip()
    if text == "false":
        return FALSE
    if re.search(r"[<>!]|(^|\s)or(\s|$)", text):
        raise ValueError(f"only equalities are supported: {text!r}")
    left, eq, right = (x.strip() for x in text.partition("="))
    a, b = _TERM.match(left), _TERM.match(right)
    if not eq or not a or not right:
        raise ValueError(f"not a literal: {text!r}")
    if b:
        return term(a[1], a[2], b[1], b[2])
    value = right[1:-1] if right[:1] == right[-1:] == '"' and len(right) > 1 else int(right) if re.fullmatch(r"-?\d+", right) else right
    return const(a[1], a[2], value)


def parse_rule(line: str) -> Rule:
    name, colon, body = line.partition(":")
    pattern, bar, implication = body.partition("|")
    premise, arrow, consequence = implication.partition("=>")
    if not (colon and bar and arrow):
        raise ValueError(f"not a rule: {line!r}")
    nodes, edges = [], []
    for part in filter(None, map(str.strip, pattern.split(","))):
        if m := _EDGE.match(part):
            edges.append((m[1], m[3], m[2]))
        elif m := _NODE.match(part):
            nodes.append((m[1], m[2]))
        else:
            raise ValueError(f"not a node or edge: {part!r}")
    literals = lambda side: tuple(parse_literal(x) for x in side.split(",") if x.strip())
    return Rule(name.strip(), Pattern(tuple(nodes), tuple(edges)), literals(premise), literals(consequence))


def _unique(rules: list[Rule]) -> list[Rule]:
    if len({r.rule_id for r in rules}) != len(rules):
        raise ValueError("a rule id is repeated")
    return rules


def parse_rules(text: str) -> list[Rule]:
    """Rules of the text form, or of a JSON array."""
    if text.lstrip().startswith("["):
        return _unique([rule_from_dict(x) for x in json.loads(text)])
    lines = (x.split("#")[0].strip() for x in text.splitlines())
    return _unique([parse_rule(x) for x in lines if x])


_LITERAL = T.StructType([T.StructField(n, T.StringType()) for n in ("kind", "lvar", "lattr", "rvar", "rattr", "const")])
RULE_SCHEMA = T.StructType([
    T.StructField("rule_id", T.StringType()),
    T.StructField("pattern", T.StructType([
        T.StructField("vars", T.ArrayType(T.StructType([T.StructField(n, T.StringType()) for n in ("var", "label")]))),
        T.StructField("edges", T.ArrayType(T.StructType([T.StructField(n, T.StringType()) for n in ("src_var", "dst_var", "label")])))])),
    T.StructField("premise", T.ArrayType(_LITERAL)),
    T.StructField("consequence", T.ArrayType(_LITERAL))])
_FIELDS = ("kind", "lvar", "lattr", "rvar", "rattr", "const")


def rule_to_dict(rule: Rule) -> dict:
    literal = lambda x: {f: getattr(x, f) for f in _FIELDS}
    return {"rule_id": rule.rule_id,
            "pattern": {"vars": [{"var": v, "label": x} for v, x in rule.pattern.vars],
                        "edges": [{"src_var": s, "dst_var": d, "label": x} for s, d, x in rule.pattern.edges]},
            "premise": [literal(x) for x in rule.premise], "consequence": [literal(x) for x in rule.consequence]}


def rule_from_dict(row: dict) -> Rule:
    literal = lambda x: Literal(**{f: x.get(f) for f in _FIELDS})
    p = row["pattern"]
    return Rule(row["rule_id"], Pattern(tuple((v["var"], v["label"]) for v in p["vars"]), tuple((e["src_var"], e["dst_var"], e["label"]) for e in p.get("edges") or [])),
                tuple(map(literal, row.get("premise") or [])), tuple(map(literal, row.get("consequence") or [])))


def rules_to_df(spark: SparkSession, rules: list[Rule]) -> DataFrame:
    return spark.createDataFrame([rule_to_dict(r) for r in rules], RULE_SCHEMA)


def rules_from_df(df: DataFrame) -> list[Rule]:
    """Rules of a table; for rule sets that fit the driver."""
    return _unique([rule_from_dict(r.asDict(recursive=True)) for r in df.select("rule_id", "pattern", "premise", "consequence").toLocalIterator()])


def fd_rule(rule_id: str, label: str, lhs: Iterable[str], rhs: Iterable[str]) -> Rule:
    """Functional dependency between attributes of one node label: equal left sides force equal right sides."""
    return Rule(rule_id, Pattern((("x", label), ("y", label))), tuple(term("x", a, "y", a) for a in lhs), tuple(term("x", a, "y", a) for a in rhs))


def cfd_rule(rule_id: str, label: str, given: dict[str, object], then: dict[str, object]) -> Rule:
    """Constants that force constants on one node."""
    return Rule(rule_id, Pattern((("x", label),)), tuple(const("x", a, v) for a, v in given.items()), tuple(const("x", a, v) for a, v in then.items()))


def egd_rule(rule_id: str, pattern: Pattern, given: Iterable[Literal], left: tuple[str, str], right: tuple[str, str]) -> Rule:
    """Premises that force two terms equal."""
    return Rule(rule_id, pattern, tuple(given), (term(*left, *right),))


def canonical_code(pattern: Pattern) -> str:
    """Equal codes mean isomorphic patterns: labels refined by neighbourhood, ties broken by trying all orders of a tie group (patterns are small)."""
    import itertools

    color = dict(pattern.vars)
    for _ in pattern.names:
        near = {v: (color[v], tuple(sorted(("o", e, color[d]) for s, d, e in pattern.edges if s == v)), tuple(sorted(("i", e, color[s]) for s, d, e in pattern.edges if d == v))) for v in color}
        rank = {c: i for i, c in enumerate(sorted(set(map(repr, near.values()))))}
        new = {v: f"{rank[repr(near[v])]:04d}" for v in color}
        if len(set(new.values())) == len(set(color.values())):
            color = new
            break
        color = new
    groups: dict[str, list[str]] = {}
    for v in sorted(color, key=color.get):
        groups.setdefault(color[v], []).append(v)
    labels, best = dict(pattern.vars), None
    for k, orders in enumerate(itertools.product(*(itertools.permutations(g) for g in groups.values()))):
        if k >= 120:  # too symmetric: keep the least code seen; equal codes stay sound
            break
        order = {v: i for i, v in enumerate(itertools.chain.from_iterable(orders))}
        code = json.dumps([[labels[v] for v in order], sorted((order[s], order[d], e) for s, d, e in pattern.edges)])
        best = code if best is None or code < best else best
    return best
