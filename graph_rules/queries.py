"""Driver queries of the rule engine and their SQL oracles."""

from __future__ import annotations

import itertools
import json
from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from .functions.rules import RULE_SCHEMA, FALSE, Literal, Pattern, Rule, cfd_rule, const, desugar, egd_rule, fd_rule, parse_rule, parse_rules, rule_to_dict, rules_from_df, rules_to_df, term
from .operators import simulation, validate
from .operators.canonical import canonical_graph, canonical_host, rule_host
from .operators.chase import chase_implied, chase_sat
from .operators.components import connected_components
from .operators.kernel import Budget, matches, saturation_rounds
from .operators.matching import frontier_matches, match_pattern, neighborhood
from .operators.reason import check_implied, check_sat, minimize
from .plans.engine import check_implied_many, check_implied_parallel, check_sat_parallel, saturate_rule_table
from .plans.planner import plan_pattern
from .plans.schedule import dependency_graph, label_counts, make_units, rank_units
from .sources import generate
from .sources.examples import IMP_CASES, SAT_CASES, WORKED
from .sources.graph import KINDS, activity_graph, commerce_graph, dialogue_graph, document_graph, load_table, vector_graph, web_graph
from .streaming.events import stream_violations, windowed_violations

Query = Callable[[SparkSession, str], DataFrame]


def key(kind: str, column: str) -> str:
    return f"({KINDS[kind] << 48} + {column})"


def pattern(text: str) -> Pattern:
    return parse_rule(f"p: {text} | =>").pattern


# ---- data rules -----------------------------------------------------------

LOCAL_SHIPPING = Rule("local_shipping", pattern("c:customer, o:order, s:supplier, n:nation, c-placed->o, o-shipped_by->s, s-in_nation->n, c-in_nation->n"), (), (FALSE,))
FUNCTIONAL_BRAND = Rule("functional_brand", pattern("x:_, y:part, z:part, x-contains->y, x-contains->z"), (), (term("y", "brand", "z", "brand"),))
FUNCTIONAL_REGION = Rule("functional_region", pattern("x:nation, y:region, z:region, x-in_region->y, x-in_region->z"), (), (term("y", "name", "z", "name"),))
COND_BRAND = Rule("cond_brand", pattern("x:part, y:part"), (term("x", "name", "y", "name"), term("x", "type", "y", "type")), (term("x", "brand", "y", "brand"),))
SIGNUP = Rule("signup_value", pattern("x:customer, y:event, z:event, x-did->y, x-did->z"), (const("y", "type", "signup"), const("z", "type", "signup")), (term("y", "value", "z", "value"),))
TRUST = Rule("trust", pattern("x:doc, t:text, y:doc, x-has_text->t, y-has_text->t"), (const("x", "quality", 1),), (const("y", "quality", 1),))
MISSING_QUALITY = Rule("missing_quality", pattern("x:doc"), (), (term("x", "quality", "x", "quality"),))
DIALOGUE_ROLE = Rule("dialogue_role", pattern("x:turn, y:turn, x-next->y"), (const("x", "role", "user"),), (const("y", "role", "assistant"),))
PAGE_LANG = Rule("page_lang", pattern("x:page"), (term("x", "url_lang", "x", "url_lang"),), (term("x", "lang", "x", "url_lang"),))

_ORDER_PART = f"(SELECT DISTINCT {key('order', 'l_orderkey')} AS x, {key('part', 'l_partkey')} AS p FROM lineitem)"
_ORDER_SUPP = f"(SELECT DISTINCT {key('order', 'l_orderkey')} AS o, {key('supplier', 'l_suppkey')} AS s FROM lineitem)"


def nodes_profile(spark: SparkSession, d: str) -> DataFrame:
    return commerce_graph(spark, d).nodes.groupBy("label").agg(F.count("*").alias("n"))


_SQL_NODES = " UNION ALL ".join(f"SELECT '{label}' AS label, count(*)::BIGINT AS n FROM {t}" for label, t in
                                (("region", "region"), ("nation", "nation"), ("customer", "customer"), ("supplier", "supplier"), ("part", "part"), ("order", "orders")))


def edges_profile(spark: SparkSession, d: str) -> DataFrame:
    return generate.edge_profile(commerce_graph(spark, d))


_SQL_EDGES = """
SELECT 'nation' AS src_label, 'in_region' AS edge, 'region' AS dst_label, count(*)::BIGINT AS n FROM nation
UNION ALL SELECT 'customer', 'in_nation', 'nation', count(*) FROM customer
UNION ALL SELECT 'supplier', 'in_nation', 'nation', count(*) FROM supplier
UNION ALL SELECT 'customer', 'placed', 'order', count(*) FROM orders
UNION ALL SELECT 'order', 'contains', 'part', count(*) FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem)
UNION ALL SELECT 'order', 'shipped_by', 'supplier', count(*) FROM (SELECT DISTINCT l_orderkey, l_suppkey FROM lineitem)
UNION ALL SELECT 'supplier', 'supplies', 'part', count(*) FROM (SELECT DISTINCT l_suppkey, l_partkey FROM lineitem)
"""


def attr_profile(spark: SparkSession, d: str) -> DataFrame:
    return generate.attr_profile(document_graph(spark, d)).where("label = 'doc'").unionByName(
        generate.attr_profile(commerce_graph(spark, d)).where("label in ('part', 'nation')"))


_SQL_ATTRS = " UNION ALL ".join(f"SELECT '{label}' AS label, '{a}' AS attr, count({c})::BIGINT AS n_present, count(DISTINCT {c})::BIGINT AS n_distinct FROM {t}" for label, t, a, c in (
    ("part", "part", "name", "p_name"), ("part", "part", "brand", "p_brand"), ("part", "part", "type", "p_type"), ("part", "part", "size", "p_size"), ("part", "part", "price", "p_retailprice"),
    ("nation", "nation", "name", "n_name"), ("doc", "documents", "lang", "lang"), ("doc", "documents", "source", "source"), ("doc", "documents", "n_chars", "n_chars"), ("doc", "documents", "sha", "text"),
    ("doc", "documents JOIN labels USING (doc_id)", "quality", "quality"), ("doc", "documents JOIN labels USING (doc_id)", "toxic", "toxic")))


def match_edge(spark: SparkSession, d: str) -> DataFrame:
    return match_pattern(commerce_graph(spark, d), pattern("c:customer, o:order, c-placed->o"), implied_labels=True)


def match_path2(spark: SparkSession, d: str) -> DataFrame:
    found = match_pattern(commerce_graph(spark, d), pattern("c:customer, o:order, s:supplier, c-placed->o, o-shipped_by->s"), implied_labels=True)
    return found.groupBy("c").agg(F.count("*").alias("n"))


def match_fork(spark: SparkSession, d: str) -> DataFrame:
    found = match_pattern(commerce_graph(spark, d), pattern("x:order, y:part, z:part, x-contains->y, x-contains->z"), implied_labels=True)
    return found.groupBy("x").agg(F.count("*").alias("n"))


def match_injective(spark: SparkSession, d: str) -> DataFrame:
    found = match_pattern(commerce_graph(spark, d), pattern("x:order, y:part, z:part, x-contains->y, x-contains->z"), injective=True, implied_labels=True)
    return found.groupBy("x").agg(F.count("*").alias("n"))


def match_wildcard(spark: SparkSession, d: str) -> DataFrame:
    found = match_pattern(commerce_graph(spark, d), pattern("x:order, y:_, x-_->y"))
    return found.groupBy("x").agg(F.count("*").alias("n"))


def match_cycle(spark: SparkSession, d: str) -> DataFrame:
    return match_pattern(commerce_graph(spark, d), LOCAL_SHIPPING.pattern)


_SQL_CYCLE = f"""
SELECT {key('customer', 'c_custkey')} AS c, o, s, {key('nation', 'c_nationkey')} AS n
FROM {_ORDER_SUPP} JOIN orders ON {key('order', 'o_orderkey')} = o JOIN customer ON c_custkey = o_custkey
JOIN supplier ON {key('supplier', 's_suppkey')} = s AND s_nationkey = c_nationkey
"""


def match_disconnected(spark: SparkSession, d: str) -> DataFrame:
    return match_pattern(commerce_graph(spark, d), pattern("x:region, y:nation"))


def match_frontier(spark: SparkSession, d: str) -> DataFrame:
    rules = [LOCAL_SHIPPING, FUNCTIONAL_REGION, Rule("edge", pattern("c:customer, o:order, c-placed->o")), Rule("part", pattern("x:part"))]
    return frontier_matches(commerce_graph(spark, d), rules).groupBy("rule_id").agg(F.count("*").alias("n"), F.sum(F.expr("aggregate(binding, 0L, (a, x) -> a + (x & 281474976710655L))")).alias("total"))


_SQL_FRONTIER = f"""
SELECT 'local_shipping' AS rule_id, count(*)::BIGINT AS n,
  sum(c - {KINDS['customer'] << 48} + o - {KINDS['order'] << 48} + s - {KINDS['supplier'] << 48} + n - {KINDS['nation'] << 48})::BIGINT AS total FROM ({_SQL_CYCLE})
UNION ALL SELECT 'functional_region', count(*), sum(n_nationkey + 2 * n_regionkey)::BIGINT FROM nation
UNION ALL SELECT 'edge', count(*), sum(o_custkey + o_orderkey)::BIGINT FROM orders
UNION ALL SELECT 'part', count(*), sum(p_partkey)::BIGINT FROM part
"""


def neighborhood_2hop(spark: SparkSession, d: str) -> DataFrame:
    g = commerce_graph(spark, d)
    return neighborhood(g, g.nodes_with("region"), 2)


_SQL_HOPS = f"""
SELECT {key('region', 'r_regionkey')} AS seed, {key('region', 'r_regionkey')} AS node FROM region
UNION SELECT {key('region', 'n_regionkey')}, {key('nation', 'n_nationkey')} FROM nation
UNION SELECT {key('region', 'n_regionkey')}, {key('supplier', 's_suppkey')} FROM nation JOIN supplier ON s_nationkey = n_nationkey
UNION SELECT {key('region', 'n_regionkey')}, {key('customer', 'c_custkey')} FROM nation JOIN customer ON c_nationkey = n_nationkey
"""


def simulation_candidates(spark: SparkSession, d: str) -> DataFrame:
    return simulation.simulation_df(commerce_graph(spark, d), pattern("c:customer, o:order, s:supplier, c-placed->o, o-shipped_by->s"))


_SQL_SIMULATION = f"""
SELECT 's' AS var, {key('supplier', 's_suppkey')} AS node FROM supplier
UNION ALL SELECT 'o', {key('order', 'o_orderkey')} FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)
UNION ALL SELECT 'c', {key('customer', 'c_custkey')} FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem))
"""


def violations_of(graph: Callable, rule: Rule, implied: bool = False) -> Query:
    return lambda spark, d: validate.violations(graph(spark, d), rule, implied)


_SQL_BRAND = f"""
SELECT a.x, a.p AS y, b.p AS z FROM {_ORDER_PART} a JOIN {_ORDER_PART} b ON a.x = b.x
JOIN part pa ON {key('part', 'pa.p_partkey')} = a.p JOIN part pb ON {key('part', 'pb.p_partkey')} = b.p WHERE pa.p_brand <> pb.p_brand
"""
_SQL_COND = f"""
SELECT {key('part', 'a.p_partkey')} AS x, {key('part', 'b.p_partkey')} AS y FROM part a JOIN part b ON a.p_name = b.p_name AND a.p_type = b.p_type WHERE a.p_brand <> b.p_brand
"""
_SQL_SIGNUP = f"""
SELECT {key('customer', 'a.user_id')} AS x, {key('event', 'a.event_id')} AS y, {key('event', 'b.event_id')} AS z
FROM events a JOIN events b ON a.user_id = b.user_id WHERE a.event_type = 'signup' AND b.event_type = 'signup' AND a.value <> b.value
"""
_SQL_DOCS = "(SELECT d.doc_id, text, quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id)"
_SQL_TRUST = f"""
SELECT {key('doc', 'a.doc_id')} AS x, {key('doc', 'b.doc_id')} AS y FROM {_SQL_DOCS} a JOIN {_SQL_DOCS} b ON a.text = b.text WHERE a.quality = 1 AND b.quality IS DISTINCT FROM 1
"""
_SQL_MISSING = f"SELECT {key('doc', 'doc_id')} AS x FROM {_SQL_DOCS} WHERE quality IS NULL"
_SQL_ROLE = f"""
SELECT {key('turn', 'conv_id * stride + turn')} AS x, {key('turn', 'conv_id * stride + nxt')} AS y FROM (SELECT max(turn) + 1 AS stride FROM conversations), (
  SELECT *, lead(turn) OVER w AS nxt, lead(role) OVER w AS nrole FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn))
WHERE nxt IS NOT NULL AND role = 'user' AND nrole IS DISTINCT FROM 'assistant'
"""


def violations_trust(spark: SparkSession, d: str) -> DataFrame:
    return validate.violations(document_graph(spark, d), TRUST, True).select("x", "y")


_GRAPHS = ((commerce_graph, (LOCAL_SHIPPING, FUNCTIONAL_BRAND, FUNCTIONAL_REGION, COND_BRAND)), (activity_graph, (SIGNUP,)), (document_graph, (TRUST, MISSING_QUALITY)), (dialogue_graph, (DIALOGUE_ROLE,)))


def violations_summary(spark: SparkSession, d: str) -> DataFrame:
    parts = [validate.summary(make(spark, d), list(rules)) for make, rules in _GRAPHS]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


_SQL_SUMMARY = "SELECT rule_id, n_matches::BIGINT AS n_matches, n_violations::BIGINT AS n_violations, n_violations = 0 AS ok FROM (" + " UNION ALL ".join((
    f"SELECT 'local_shipping' AS rule_id, count(*) AS n_matches, count(*) AS n_violations FROM ({_SQL_CYCLE})",
    f"SELECT 'functional_brand', (SELECT sum(n * n) FROM (SELECT count(*) AS n FROM {_ORDER_PART} GROUP BY x)), (SELECT count(*) FROM ({_SQL_BRAND}))",
    "SELECT 'functional_region', (SELECT count(*) FROM nation), 0",
    f"SELECT 'cond_brand', (SELECT sum(n * n) FROM (SELECT count(*) AS n FROM part GROUP BY p_name, p_type)), (SELECT count(*) FROM ({_SQL_COND}))",
    f"SELECT 'signup_value', (SELECT sum(n * n) FROM (SELECT count(*) AS n FROM events WHERE event_type = 'signup' GROUP BY user_id)), (SELECT count(*) FROM ({_SQL_SIGNUP}))",
    f"SELECT 'trust', (SELECT count(*) FROM {_SQL_DOCS} a JOIN documents b ON a.text = b.text WHERE a.quality = 1), (SELECT count(*) FROM ({_SQL_TRUST}))",
    f"SELECT 'missing_quality', (SELECT count(*) FROM documents), (SELECT count(*) FROM ({_SQL_MISSING}))",
    f"SELECT 'dialogue_role', (SELECT count(*) FROM (SELECT role, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM conversations) WHERE nxt IS NOT NULL AND role = 'user'), (SELECT count(*) FROM ({_SQL_ROLE}))",
)) + ")"


def model_check(spark: SparkSession, d: str) -> DataFrame:
    """Whether the commerce graph is a model of single rules: it obeys and matches them."""
    g = commerce_graph(spark, d)
    rows = [(r.rule_id, validate.is_model(g, [r])) for r in (FUNCTIONAL_REGION, FUNCTIONAL_BRAND, COND_BRAND)]
    return spark.createDataFrame(rows, "rule_id string, is_model boolean")


_SQL_MODEL = f"SELECT rule_id, n_matches > 0 AND n_violations = 0 AS is_model FROM ({_SQL_SUMMARY}) WHERE rule_id IN ('functional_region', 'functional_brand', 'cond_brand')"


# ---- worked rules with constants of a table ---------------------------------

_DIGITS = {"p": "c_nationkey % 3", "q": "CAST(floor(abs(c_acctbal)) AS BIGINT) % 3", "r": "CAST(floor(abs(c_acctbal) / 10) AS BIGINT) % 3"}
_PARAMETERS = (f"SELECT p, q, r, CAST(count(*) AS BIGINT) AS n FROM (SELECT {', '.join(f'CAST({e} AS BIGINT) AS {c}' for c, e in _DIGITS.items())} FROM customer "
               "WHERE c_nationkey IS NOT NULL AND c_acctbal IS NOT NULL) GROUP BY p, q, r")
_PLACES = {"i:0": "p", "i:1": "q", "i:2": "r"}


def parameters(spark: SparkSession, d: str) -> DataFrame:
    """(p, q, r, n): the constants that customers give to rules, at most 27 rows: nation and two digits of the balance, by threes; n customers each."""
    rows = load_table(spark, d, "customer").where("c_nationkey is not null and c_acctbal is not null").select(*[F.expr(f"CAST({e} AS BIGINT)").alias(c) for c, e in _DIGITS.items()])
    return rows.groupBy("p", "q", "r").agg(F.count("*").alias("n"))


def with_constants(rule: Rule, p: int, q: int, r: int) -> Rule:
    """The rule with 0, 1 and 2 replaced by p, q and r."""
    new = {"i:0": f"i:{p}", "i:1": f"i:{q}", "i:2": f"i:{r}"}
    swap = lambda side: tuple(replace(x, const=new.get(x.const, x.const)) for x in side)
    return replace(rule, premise=swap(rule.premise), consequence=swap(rule.consequence))


def for_parameters(spark: SparkSession, d: str, solve: Callable, schema: str) -> DataFrame:
    """(p, q, r, n, ...): the rows of ``solve(set_constants)``, in the tasks, for all constants that the table gives; each rule set is solved once."""
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rows = []
            for p, q, r, n in pdf[["p", "q", "r", "n"]].itertuples(index=False):
                rows += [(p, q, r, n, *x) for x in solve(lambda rule, p=p, q=q, r=r: with_constants(rule, p, q, r))]
            yield pd.DataFrame(rows, columns=["p", "q", "r", "n", *names])

    return parameters(spark, d).mapInPandas(run, f"p bigint, q bigint, r bigint, n bigint, {schema}")


def rules_of_parameters(spark: SparkSession, d: str, rules: list[Rule]) -> DataFrame:
    """A rule table: every rule with the constants that the table gives."""
    made = for_parameters(spark, d, lambda put: [(json.dumps(rule_to_dict(put(r))),) for r in rules], "rule string")
    named = made.select("p", "q", "r", F.from_json("rule", RULE_SCHEMA).alias("x")).select("x.*", F.concat("x.rule_id", F.lit("_"), F.concat("p", "q", "r")).alias("full"))
    return named.select(F.col("full").alias("rule_id"), "pattern", "premise", "consequence")


def sql_parameters(rules: list[Rule], phi: Rule | None, rounds: int) -> str:
    """``sql_saturation`` for all constants of the table at once: facts (p, q, r, node, attr, const)."""
    rules = [desugar(x) for x in rules]
    graph = rule_host(phi)[0] if phi else canonical_host(rules)
    value = lambda c: f"('i:' || {_PLACES[c]})" if c in _PLACES else f"'{c}'"
    parts = [f"ps AS ({_PARAMETERS})", f"hn AS (SELECT * FROM {_values(graph.nodes)} t(node, label))", f"he AS (SELECT * FROM {_values(graph.edges or [(-1, -1, '')])} t(src, dst, label))"]
    for i, r in enumerate(rules):
        cond = [f"{v}.label = '{x}'" for v, x in r.pattern.vars if x != "_"]
        cond += [f"EXISTS (SELECT 1 FROM he WHERE src = {s}.node AND dst = {t}.node" + (f" AND label = '{e}')" if e != "_" else ")") for s, t, e in r.pattern.edges]
        parts.append(f"m{i} AS (SELECT {', '.join(f'{v}.node AS n_{v}' for v in r.pattern.names)} FROM {', '.join(f'hn {v}' for v in r.pattern.names)}" + (f" WHERE {' AND '.join(cond)}" if cond else "") + ")")
    at = rule_host(phi)[1] if phi else {}
    seed = [f"SELECT p, q, r, {at[x.lvar]} AS node, '{x.lattr}' AS attr, {value(x.const)} AS const FROM ps" for x in phi.premise] if phi else []
    parts.append("f0 AS (" + (" UNION ".join(seed) or "SELECT p, q, r, -1 AS node, '' AS attr, '' AS const FROM ps WHERE false") + ")")
    for k in range(rounds):
        found = [f"SELECT p, q, r, node, attr, const FROM f{k}"]
        for i, r in enumerate(rules):
            where = [f"EXISTS (SELECT 1 FROM f{k} f WHERE f.p = ps.p AND f.q = ps.q AND f.r = ps.r AND f.node = m{i}.n_{x.lvar} AND f.attr = '{x.lattr}' AND f.const = "
                     + (f"('i:' || ps.{_PLACES[x.const]})" if x.const in _PLACES else f"'{x.const}'") + ")" for x in r.premise]
            found += [f"SELECT p, q, r, n_{x.lvar}, '{x.lattr}', {value(x.const)} FROM ps, m{i}" + (f" WHERE {' AND '.join(where)}" if where else "") for x in r.consequence]
        parts.append(f"f{k + 1} AS ({' UNION '.join(found)})")
    return f"WITH {', '.join(parts)} "


_SAME = "f.p = ps.p AND f.q = ps.q AND f.r = ps.r"
_CLASH_FOR = f"EXISTS (SELECT 1 FROM f4 f WHERE {_SAME} GROUP BY node, attr HAVING count(DISTINCT const) > 1)"


def _goal_for(phi: Rule) -> str:
    at = rule_host(phi)[1]
    value = lambda c: f"('i:' || ps.{_PLACES[c]})" if c in _PLACES else f"'{c}'"
    return " AND ".join(f"EXISTS (SELECT 1 FROM f4 f WHERE {_SAME} AND f.node = {at[x.lvar]} AND f.attr = '{x.lattr}' AND f.const = {value(x.const)})" for x in phi.consequence) or "true"


# ---- canonical hosts, units, classes ----------------------------------------

EX4 = SAT_CASES["ex4"][0]


def canonical_nodes(spark: SparkSession, d: str) -> DataFrame:
    return canonical_graph(rules_of_parameters(spark, d, EX4))[0]


def canonical_edges(spark: SparkSession, d: str) -> DataFrame:
    return canonical_graph(rules_of_parameters(spark, d, EX4))[1]


def _values(rows: list[tuple]) -> str:
    show = lambda v: "NULL" if v is None else str(v) if isinstance(v, int) else "'" + str(v).replace("'", "''") + "'"
    return "(VALUES " + ", ".join("(" + ", ".join(map(show, r)) + ")" for r in rows) + ")"


_STAR = {"g07": "bbc", "g09": "bbc", "g10": "bcc"}
_SQL_CANON_NODES = f"SELECT host || '_' || p || q || r AS host, pos::BIGINT AS pos, var, label FROM {_values([(h, i, v, x) for h, s in _STAR.items() for i, (v, x) in enumerate(zip('xyzw', 'a' + s, strict=True))])} t(host, pos, var, label), ({_PARAMETERS}) ps"
_SQL_CANON_EDGES = f"SELECT host || '_' || p || q || r AS host, 'x' AS src_var, v AS dst_var, 'e' AS label FROM {_values([(h,) for h in _STAR])} a(host), {_values([(v,) for v in 'yzw'])} b(v), ({_PARAMETERS}) ps"


def units_example(spark: SparkSession, d: str) -> DataFrame:
    host = canonical_host(EX4).host()
    plans = {r.rule_id: plan_pattern(r.pattern, label_counts(host)) for r in EX4}
    units = rank_units(EX4, make_units(EX4, host, plans), host, plans)
    return spark.createDataFrame([(u.rule_id, u.binding[0], u.rank) for u in units], "rule_id string, pivot bigint, rank int")


_SQL_UNITS = f"""
SELECT r.rule_id, h.i::BIGINT * 65536 AS pivot, r.rank::INT AS rank FROM {_values([("g07", 0), ("g09", 1), ("g10", 2)])} r(rule_id, rank), (SELECT unnest(range(3)) AS i) h
"""


def dependency_example(spark: SparkSession, d: str) -> DataFrame:
    def solve(put: Callable) -> list[tuple]:
        rules = [put(r) for r in EX4]
        host = canonical_host(rules).host()
        plans = {r.rule_id: plan_pattern(r.pattern, label_counts(host)) for r in rules}
        return [(a.rule_id, a.binding[0], b.rule_id, b.binding[0]) for a, b in dependency_graph(rules, make_units(rules, host, plans), host, plans)]

    return for_parameters(spark, d, solve, "src_rule string, src_pivot bigint, dst_rule string, dst_pivot bigint")


_SQL_DEPS = f"""
WITH ps AS ({_PARAMETERS}), forces AS (SELECT * FROM {_values([("g07", "A"), ("g07", "B"), ("g09", "C"), ("g10", "A")])} t(rule_id, attr)),
reads AS (SELECT * FROM {_values([("g09", "B"), ("g10", "C")])} t(rule_id, attr))
SELECT DISTINCT p, q, ps.r, n, f.rule_id AS src_rule, h.i::BIGINT * 65536 AS src_pivot, r.rule_id AS dst_rule, h.i::BIGINT * 65536 AS dst_pivot
FROM forces f JOIN reads r ON f.attr = r.attr, (SELECT unnest(range(3)) AS i) h, ps
"""


def closure_classes(spark: SparkSession, d: str) -> DataFrame:
    """Classes of parts that share name and type, each linked to the next of its group only, and of documents that share a text, linked to the smallest."""
    part, docs = load_table(spark, d, "part"), load_table(spark, d, "documents")
    p = part.select((F.col("p_partkey") * 2).alias("a"), (F.lag("p_partkey", 1).over(Window.partitionBy("p_name", "p_type").orderBy("p_partkey")) * 2).alias("b")).select(
        "a", F.coalesce("b", "a").alias("b"))
    named = docs.where("text is not null").select("doc_id", F.sha2("text", 256).alias("h"))
    t = named.groupBy("h").agg(F.min("doc_id").alias("b")).join(named, "h").select((F.col("doc_id") * 2 + 1).alias("a"), (F.col("b") * 2 + 1).alias("b"))
    return connected_components(p.unionByName(t))


_SQL_CLOSURE = """
SELECT p_partkey * 2 AS node, min(p_partkey) OVER (PARTITION BY p_name, p_type) * 2 AS root FROM part
UNION ALL SELECT doc_id * 2 + 1, min(doc_id) OVER (PARTITION BY text) * 2 + 1 FROM documents
"""


# ---- saturation in SQL --------------------------------------------------------

def sql_saturation(rules: list[Rule], phi: Rule | None, rounds: int) -> str:
    """Constant facts of a host after some rounds, as unrolled SQL: (node, attr, const). For rules with constant literals only."""
    rules = [desugar(r) for r in rules]
    graph = rule_host(phi)[0] if phi else canonical_host(rules)
    parts = [f"hn AS (SELECT * FROM {_values(graph.nodes)} t(node, label))"]
    parts.append(f"he AS (SELECT * FROM {_values(graph.edges or [(-1, -1, '')])} t(src, dst, label))")
    for i, r in enumerate(rules):
        tables = [f"hn {v}" for v in r.pattern.names]
        cond = [f"{v}.label = '{x}'" for v, x in r.pattern.vars if x != "_"]
        cond += [f"EXISTS (SELECT 1 FROM he WHERE src = {s}.node AND dst = {t}.node" + (f" AND label = '{e}')" if e != "_" else ")") for s, t, e in r.pattern.edges]
        parts.append(f"m{i} AS (SELECT {', '.join(f'{v}.node AS {v}' for v in r.pattern.names)} FROM {', '.join(tables)}" + (f" WHERE {' AND '.join(cond)}" if cond else "") + ")")
    seed = [(rule_host(phi)[1][x.lvar], x.lattr, x.const) for x in phi.premise] if phi else []
    parts.append(f"f0 AS (SELECT * FROM {_values(seed or [(-1, '', '')])} t(node, attr, const)" + ("" if seed else " WHERE node >= 0") + ")")
    for k in range(rounds):
        found = [f"SELECT node, attr, const FROM f{k}"]
        for i, r in enumerate(rules):
            where = [f"EXISTS (SELECT 1 FROM f{k} WHERE node = m{i}.{x.lvar} AND attr = '{x.lattr}' AND const = '{x.const}')" for x in r.premise]
            found += [f"SELECT {x.lvar}, '{x.lattr}', '{x.const}' FROM m{i}" + (f" WHERE {' AND '.join(where)}" if where else "") for x in r.consequence]
        parts.append(f"f{k + 1} AS ({' UNION '.join(found)})")
    return f"WITH {', '.join(parts)} "


def _plain(rules: list[Rule]) -> bool:
    return all(x.kind != "term" for r in rules for x in (*r.premise, *r.consequence))


SQL_SAT = {k: v for k, v in SAT_CASES.items() if _plain(v[0])}
SQL_IMP = {k: v for k, v in IMP_CASES.items() if _plain([*v[0], v[1]])}
_ROUNDS = 4
_CLASH = "EXISTS (SELECT 1 FROM f4 GROUP BY node, attr HAVING count(DISTINCT const) > 1)"


def _sql_sat(extra: str = "") -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({sql_saturation(v[0], None, _ROUNDS)} SELECT '{k}' AS case_id, NOT {_CLASH} AS verdict{extra})" for k, v in SQL_SAT.items())


def _sql_imp(extra: str = "") -> str:
    parts = []
    for k, (rules, phi, _) in SQL_IMP.items():
        at = rule_host(phi)[1]
        goal = " AND ".join(f"EXISTS (SELECT 1 FROM f4 WHERE node = {at[x.lvar]} AND attr = '{x.lattr}' AND const = '{x.const}')" for x in phi.consequence) or "true"
        parts.append(f"SELECT * FROM ({sql_saturation(rules, phi, _ROUNDS)} SELECT '{k}' AS case_id, ({_CLASH}) OR ({goal}) AS verdict{extra})")
    return " UNION ALL ".join(parts)


def saturation_facts(spark: SparkSession, d: str) -> DataFrame:
    """Constant facts of the worked example by synchronous round of the kernel, the two rounds before a conflict can come."""
    def solve(put: Callable) -> list[tuple]:
        rules = [put(r) for r in EX4]
        host = canonical_host(rules).host()
        found = [(r, plan.binding(row)) for r in rules for plan in [plan_pattern(r.pattern, label_counts(host))] for row in matches(host, plan)]
        return [(k, m[0], m[1], c.value(m)) for k, c in enumerate(saturation_rounds(host, found, 2), 1) for m in c.parent if m[0] != "=" and c.value(m) is not None]

    return for_parameters(spark, d, solve, "round int, node bigint, attr string, const string")


_SQL_FACTS = " UNION ALL ".join(f"SELECT * FROM ({sql_parameters(EX4, None, k)} SELECT p, q, r, n, {k}::INT AS round, node::BIGINT AS node, attr, const FROM f{k} JOIN ps USING (p, q, r))" for k in (1, 2))


def sat_verdicts(spark: SparkSession, d: str) -> DataFrame:
    return for_parameters(spark, d, lambda put: [(k, check_sat([put(r) for r in v[0]]).answer) for k, v in SQL_SAT.items()], "case_id string, verdict boolean")


def imp_verdicts(spark: SparkSession, d: str) -> DataFrame:
    return for_parameters(spark, d, lambda put: [(k, check_implied([put(r) for r in v[0]], put(v[1])).answer) for k, v in SQL_IMP.items()], "case_id string, verdict boolean")


def chase_verdicts(spark: SparkSession, d: str) -> DataFrame:
    def solve(put: Callable) -> list[tuple]:
        return [(f"sat_{k}", chase_sat([put(r) for r in v[0]]).answer) for k, v in SQL_SAT.items()] + [
            (f"imp_{k}", chase_implied([put(r) for r in v[0]], put(v[1])).answer) for k, v in SQL_IMP.items()]

    return for_parameters(spark, d, solve, "case_id string, verdict boolean")


def _sql_sat_for(prefix: str = "") -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({sql_parameters(v[0], None, _ROUNDS)} SELECT p, q, r, n, '{prefix}{k}' AS case_id, NOT {_CLASH_FOR} AS verdict FROM ps)" for k, v in SQL_SAT.items())


def _sql_imp_for(cases: dict, prefix: str = "", name: str = "case_id", verdict: str = "verdict") -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({sql_parameters(v[0], v[1], _ROUNDS)} SELECT p, q, r, n, '{prefix}{k}' AS {name}, ({_CLASH_FOR}) OR ({_goal_for(v[1])}) AS {verdict} FROM ps)" for k, v in cases.items())


PARALLEL = {"by_host": {}, "replicated": {"mode": "replicated"}, "not_pipelined": {"mode": "replicated", "pipelined": False}, "not_split": {"mode": "replicated", "splitting": False},
            "split": {"mode": "replicated", "budget": Budget(None, 4)}, "unordered": {"mode": "replicated", "ordered": False}, "shared": {"mode": "replicated", "share": True}}


def _together(calls: list[Callable]) -> list:
    """Results of small independent calls, whose jobs share the cluster."""
    with ThreadPoolExecutor(8) as pool:
        return list(pool.map(lambda call: call(), calls))


def sat_parallel(spark: SparkSession, d: str) -> DataFrame:
    """Parallel verdicts of all worked cases in both modes and every ablation."""
    asked = [(v, k) for v in PARALLEL for k in SQL_SAT]
    got = _together([lambda v=v, k=k: check_sat_parallel(spark, SQL_SAT[k][0], workers=2, tasks_per_worker=1, **PARALLEL[v]).answer for v, k in asked])
    return spark.createDataFrame([(v, k, x) for (v, k), x in zip(asked, got, strict=True)], "variant string, case_id string, verdict boolean")


def imp_parallel_variants(spark: SparkSession, d: str) -> DataFrame:
    """Parallel implication, one host whose units are dealt to all workers, of all worked cases in every ablation."""
    asked = [(v, k) for v in PARALLEL if v != "by_host" for k in SQL_IMP]
    got = _together([lambda v=v, k=k: check_implied_parallel(spark, *SQL_IMP[k][:2], workers=2, tasks_per_worker=1, **PARALLEL[v]).answer for v, k in asked])
    return spark.createDataFrame([(v, k, x) for (v, k), x in zip(asked, got, strict=True)], "variant string, case_id string, verdict boolean")


def trap_verdicts(spark: SparkSession, d: str) -> DataFrame:
    """Verdicts of the cases with equalities between terms, which the SQL rounds do not state: sequential, chase and parallel."""
    cases = {k: v[0] for k, v in SAT_CASES.items() if k not in SQL_SAT}
    rows = [("sequential", k, check_sat(r).answer) for k, r in cases.items()] + [("chase", k, chase_sat(r).answer) for k, r in cases.items()]
    asked = [(v, k) for v in PARALLEL for k in cases]
    got = _together([lambda v=v, k=k: check_sat_parallel(spark, cases[k], workers=2, tasks_per_worker=1, **PARALLEL[v]).answer for v, k in asked])
    return spark.createDataFrame(rows + [(v, k, x) for (v, k), x in zip(asked, got, strict=True)], "variant string, case_id string, verdict boolean")


# hand-derived answers; the SQL rounds cover constants only
_SQL_TRAPS = (f"SELECT v AS variant, case_id, verdict FROM {_values([(v,) for v in ('sequential', 'chase', *PARALLEL)])} a(v), "
              f"(SELECT case_id, answer = 1 AS verdict FROM {_values([(k, int(v[1])) for k, v in SAT_CASES.items() if not _plain(v[0])])} t(case_id, answer)) c")


def imp_parallel(spark: SparkSession, d: str) -> DataFrame:
    """Implication of all example rules, with every constant that the table gives, by one rule set in one bulk job."""
    phis = [p for p in {p.rule_id: p for _, p, _ in IMP_CASES.values()}.values()]
    table = rules_of_parameters(spark, d, phis)
    got = check_implied_many(spark, IMP_CASES["imp_13"][0], rules_from_df(table))  # at most 27 a rule
    return spark.createDataFrame([(k, v.answer) for k, v in got.items()], "case_id string, verdict boolean")


_BULK = {p.rule_id: ([replace(r, premise=tuple(replace(x, const=f"={x.const}") for x in r.premise), consequence=tuple(replace(x, const=f"={x.const}") for x in r.consequence))
                      for r in IMP_CASES["imp_13"][0]], p) for _, p, _ in IMP_CASES.values()}
_SQL_IMP_PARALLEL = f"SELECT case_id || '_' || p || q || r AS case_id, verdict FROM ({_sql_imp_for(_BULK)})".replace("'=i:", "'i:")  # the set keeps its own constants


HELD = [WORKED[k] for k in ("g11", "g12", "g13", "g14", "g08")]


def hold_one_out_verdicts(spark: SparkSession, d: str) -> DataFrame:
    """Whether each rule of a set follows from the others."""
    def solve(put: Callable) -> list[tuple]:
        return [(r.rule_id, check_implied(rest, r).answer) for rest, r in generate.hold_one_out([put(r) for r in HELD])]

    return for_parameters(spark, d, solve, "rule_id string, implied boolean")


def _sql_held() -> str:
    return _sql_imp_for({r.rule_id: (rest, r) for rest, r in generate.hold_one_out(HELD)}, "", "rule_id", "implied")


def variants_agree(spark: SparkSession, d: str) -> DataFrame:
    """Distinct verdicts over orders, eager and late enforcement, shared prefixes and the chase."""
    rows = []
    for k, v in SQL_SAT.items():
        got = {check_sat(v[0], order=o, eager=e, share=s).answer for o, e, s in itertools.product(("dependency", "given", "random"), (True, False), (True, False))} | {chase_sat(v[0]).answer}
        rows.append((f"sat_{k}", len(got), got == {True}))
    for k, v in SQL_IMP.items():
        got = {check_implied(v[0], v[1], order=o, eager=e, share=s).answer for o, e, s in itertools.product(("dependency", "given"), (True, False), (True, False))} | {chase_implied(v[0], v[1]).answer}
        rows.append((f"imp_{k}", len(got), got == {True}))
    return spark.createDataFrame(rows, "case_id string, n_verdicts int, verdict boolean")


_SQL_VARIANTS = f"SELECT 'sat_' || case_id AS case_id, 1::INT AS n_verdicts, verdict FROM ({_sql_sat()}) UNION ALL SELECT 'imp_' || case_id, 1::INT, verdict FROM ({_sql_imp()})"


def model_nodes(spark: SparkSession, d: str) -> DataFrame:
    """The model of a satisfiable worked example, as attributes."""
    def solve(put: Callable) -> list[tuple]:
        return [(n, a, v) for (n, a), v in sorted(check_sat([put(r) for r in SAT_CASES["pair_07_09"][0]]).model.attrs.items())]

    return for_parameters(spark, d, solve, "node bigint, attr string, const string")


_SQL_MODEL_NODES = f"SELECT * FROM ({sql_parameters(SAT_CASES['pair_07_09'][0], None, _ROUNDS)} SELECT p, q, r, n, node::BIGINT AS node, attr, const FROM f4 JOIN ps USING (p, q, r))"


def rule_table_components(spark: SparkSession, d: str) -> DataFrame:
    rules = list({r.rule_id: r for k in ("ex4", "ex2b") for r in SAT_CASES[k][0]}.values())
    return saturate_rule_table(rules_to_df(spark, rules))


_TABLE_RULES = list({r.rule_id: r for k in ("ex4", "ex2b") for r in SAT_CASES[k][0]}.values())


def _sql_components() -> str:
    parts = [f"SELECT * FROM ({sql_saturation(_TABLE_RULES, Rule(r.rule_id, r.pattern), _ROUNDS)} SELECT '{r.rule_id}' AS host, NOT {_CLASH} AS satisfiable)" for r in _TABLE_RULES]
    return " UNION ALL ".join(parts)


JOINT_RULES = parse_rules("""
j1: x:a, z:c, x-e->z | => x.A = 1
j2: x:a, y:b | x.A = 1 => y.B = 2
j3: y:b, w:d, y-f->w | => y.B = 3
""")


def rule_table_joint(spark: SparkSession, d: str) -> DataFrame:
    """A rule table with a disconnected rule, which makes its components one; with the contradicting rule and without it."""
    parts = [saturate_rule_table(rules_to_df(spark, rules), chunk=1).withColumn("rules", F.lit(len(rules))) for rules in (JOINT_RULES, JOINT_RULES[:2])]
    return parts[0].unionByName(parts[1]).select("rules", "host", "satisfiable")


_SQL_JOINT = " UNION ALL ".join(
    f"SELECT {len(rules)}::INT AS rules, host, satisfiable FROM (SELECT * FROM ({sql_saturation(rules, None, _ROUNDS)} SELECT NOT {_CLASH} AS satisfiable)), {_values([(r.rule_id,) for r in rules])} t(host)"
    for rules in (JOINT_RULES, JOINT_RULES[:2]))


FREE_RULES = parse_rules("""
f1: x:a, y:b, x-e->y | => x.A = y.B
f2: x:c, y:d, x-e->y | => x.A = y.B, y.C = 0
""")


def free_classes(spark: SparkSession, d: str) -> DataFrame:
    """A model's fresh constants: classes without a constant get one each, different from all others."""
    def solve(put: Callable) -> list[tuple]:
        first: dict[str, int] = {}
        return [(k, a, v.startswith("fresh:"), None if v.startswith("fresh:") else v, first.setdefault(v, k)) for (k, a), v in sorted(check_sat([put(r) for r in FREE_RULES]).model.attrs.items())]

    return for_parameters(spark, d, solve, "node bigint, attr string, fresh boolean, const string, class bigint")


_SQL_FREE = (f"SELECT p, q, r, n, node::BIGINT AS node, attr, fresh = 1 AS fresh, CASE WHEN fresh = 0 THEN 'i:' || p END AS const, class::BIGINT AS class FROM "
             f"{_values([(0, 'A', 1, 0), (1, 'B', 1, 0), (65536, 'A', 1, 65536), (65537, 'B', 1, 65536), (65537, 'C', 0, 65537)])} t(node, attr, fresh, class), ({_PARAMETERS}) ps")


def rule_table_summary(spark: SparkSession, d: str) -> DataFrame:
    """Matches and violations of a rule set in one plan: connected rules as rows, the disconnected one beside them."""
    return validate.table_summary(commerce_graph(spark, d), list(_GRAPHS[0][1]))


def rule_table_violations(spark: SparkSession, d: str) -> DataFrame:
    """Violations of the document rules, found by the plan for rule sets."""
    return validate.table_violations(document_graph(spark, d), [TRUST, MISSING_QUALITY]).select("rule_id", F.element_at("binding", 1).alias("x"), F.element_at("binding", -1).alias("y"))


def obeys_by_rule(spark: SparkSession, d: str) -> DataFrame:
    return validate.obeys_by_rule(commerce_graph(spark, d), [LOCAL_SHIPPING, FUNCTIONAL_REGION])


WEAKER = Rule("weaker_region", FUNCTIONAL_REGION.pattern, (const("x", "name", "FRANCE"),), FUNCTIONAL_REGION.consequence)
WEAKER_SHIPPING = Rule("weaker_shipping", LOCAL_SHIPPING.pattern, (term("c", "name", "c", "name"),), (FALSE,))


def minimized_violations(spark: SparkSession, d: str) -> DataFrame:
    """Violations after redundant rules are removed."""
    _, found = validate.detect_minimized(commerce_graph(spark, d), [WEAKER, LOCAL_SHIPPING, FUNCTIONAL_REGION, WEAKER_SHIPPING])
    return found.groupBy("rule_id").agg(F.count("*").alias("n"))


FD_BRAND = fd_rule("fd_brand", "part", ["name", "type"], ["brand"])
CFD_STATUS = cfd_rule("cfd_status", "order", {"status": "O"}, {"priority": "1-URGENT"})
EGD_SIZE = egd_rule("egd_size", pattern("x:order, y:part, z:part, x-contains->y, x-contains->z"), [term("y", "size", "z", "size")], ("y", "brand"), ("z", "brand"))
_SQL_EGD = f"""
SELECT a.x, a.p AS y, b.p AS z FROM {_ORDER_PART} a JOIN {_ORDER_PART} b ON a.x = b.x
JOIN part pa ON {key('part', 'pa.p_partkey')} = a.p JOIN part pb ON {key('part', 'pb.p_partkey')} = b.p WHERE pa.p_size = pb.p_size AND pa.p_brand <> pb.p_brand
"""


def minimized_rules(spark: SparkSession, d: str) -> DataFrame:
    """All rules mined from the commerce graph and weakened copies of some, without the redundant ones."""
    mined = generate.mine_rules(commerce_graph(spark, d), min_support=5)
    kept = minimize([*mined, *generate.weakened(mined, 5, 1)])
    return spark.createDataFrame([(r.rule_id, str(r)) for r in kept], "rule_id string, rule string")


def mined_total(spark: SparkSession, d: str) -> DataFrame:
    """Mined rules that say that all nodes of a label have an attribute."""
    rows = [(r.pattern.vars[0][1], r.consequence[0].lattr) for r in generate.mine_rules(commerce_graph(spark, d), min_support=20)
            if len(r.pattern.vars) == 1 and not r.premise and r.consequence[0].kind == "term"]
    return spark.createDataFrame(rows, "label string, attr string")


_COMMERCE_ATTRS = {"nation": ("nation", {"name": "n_name"}), "region": ("region", {"name": "r_name"}), "customer": ("customer", {"segment": "c_mktsegment", "acctbal": "c_acctbal", "name": "c_name"}),
                   "supplier": ("supplier", {"acctbal": "s_acctbal", "name": "s_name"}), "part": ("part", {"name": "p_name", "brand": "p_brand", "type": "p_type", "size": "p_size", "price": "p_retailprice"}),
                   "order": ("orders", {"status": "o_orderstatus", "priority": "o_orderpriority", "year": "year(o_orderdate)", "totalprice": "o_totalprice"})}
_SQL_TOTAL = " UNION ALL ".join(f"SELECT '{label}' AS label, '{a}' AS attr FROM {t} HAVING count({c}) = count(*) AND count(*) >= 20 AND count(DISTINCT {c}) > 1"
                                for label, (t, cols) in _COMMERCE_ATTRS.items() for a, c in cols.items())


def stream_rule(spark: SparkSession, d: str) -> DataFrame:
    """The stream form of a rule, two signups of a customer within a day have one value, on the table of events."""
    events = load_table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return stream_violations(events, activity_graph(spark, d).nodes_with("customer"), SIGNUP, "1 day").select("x", "y", "z")


_SQL_STREAM = f"""
SELECT {key('customer', 'a.user_id')} AS x, {key('event', 'a.event_id')} AS y, {key('event', 'b.event_id')} AS z FROM events a JOIN events b ON a.user_id = b.user_id
WHERE a.event_type = 'signup' AND b.event_type = 'signup' AND a.value <> b.value AND b.ts >= a.ts - INTERVAL 1 DAY AND b.ts <= a.ts + INTERVAL 1 DAY
"""


_FD_ATTRS = {"part": ["name", "brand", "type", "size"], "order": ["status", "priority", "year"]}


def mined_rules_fd(spark: SparkSession, d: str) -> DataFrame:
    return generate.exact_dependencies(commerce_graph(spark, d), ["part", "order"], _FD_ATTRS, 1).unionByName(
        generate.exact_dependencies(document_graph(spark, d), ["doc"], {"doc": ["lang", "source", "n_chars", "sha"]}, 1))


def _sql_fd() -> str:
    spec = {"part": ("part", {"name": "p_name", "brand": "p_brand", "type": "p_type", "size": "p_size"}), "order": ("orders", {"status": "o_orderstatus", "priority": "o_orderpriority", "year": "year(o_orderdate)"}),
            "doc": ("documents", {"lang": "lang", "source": "source", "n_chars": "n_chars", "sha": "text"})}
    parts = []
    for label, (table, cols) in spec.items():
        for a, b in itertools.permutations(cols, 2):
            parts.append(f"SELECT '{label}' AS label, '{a}' AS lhs, '{b}' AS rhs, sum(CASE WHEN n > 1 THEN n ELSE 0 END)::BIGINT AS support FROM (SELECT count(*) AS n, count({cols[b]}) AS ny, count(DISTINCT {cols[b]}) AS nd "
                         f"FROM {table} WHERE {cols[a]} IS NOT NULL GROUP BY {cols[a]}) HAVING bool_and(nd = 1 AND n = ny) AND sum(CASE WHEN n > 1 THEN n ELSE 0 END) >= 1")
    return " UNION ALL ".join(parts)


def generated_rules_stats(spark: SparkSession, d: str) -> DataFrame:
    profile = generate.graph_profile(commerce_graph(spark, d))
    rules = generate.generate_rules_df(spark, profile, 200, 6, 5, seed=1)
    return rules.groupBy(F.size("pattern.vars").alias("n_vars"), F.size("consequence").alias("n_consequence")).agg(F.count("*").alias("n"))


def _windows(spark: SparkSession, d: str, *args, **options) -> DataFrame:
    events = load_table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return windowed_violations(events, *args, watermark=None, **options).select(F.date_format("window_start", "yyyy-MM-dd HH:mm:ss").alias("window_start"), "user_id", "n_events")


def events_windowed(spark: SparkSession, d: str) -> DataFrame:
    return _windows(spark, d, "1 day")


def events_sliding(spark: SparkSession, d: str) -> DataFrame:
    return _windows(spark, d, "2 days", "1 day")


def events_session(spark: SparkSession, d: str) -> DataFrame:
    return _windows(spark, d, session_gap="6 hours")


_SQL_WINDOW = """
SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS window_start, user_id, count(*)::BIGINT AS n_events
FROM events WHERE event_type = 'signup' GROUP BY 1, 2 HAVING min(value) <> max(value)
"""
_SQL_SLIDING = """
SELECT strftime(w, '%Y-%m-%d %H:%M:%S') AS window_start, user_id, count(*)::BIGINT AS n_events FROM (
  SELECT *, date_trunc('day', ts)::TIMESTAMP AS w FROM events UNION ALL SELECT *, date_trunc('day', ts)::TIMESTAMP - INTERVAL 1 DAY FROM events)
WHERE event_type = 'signup' GROUP BY 1, 2 HAVING min(value) <> max(value)
"""
_SQL_SESSION = """
WITH marked AS (SELECT *, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events WHERE event_type = 'signup'),
numbered AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM marked)
SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS window_start, user_id, count(*)::BIGINT AS n_events FROM numbered GROUP BY user_id, s HAVING min(value) <> max(value)
"""


def web_profile(spark: SparkSession, d: str) -> DataFrame:
    return generate.edge_profile(web_graph(spark, d)).where("edge = 'links_to'")


_SQL_WEB = """
SELECT 'page' AS src_label, 'links_to' AS edge, 'path' AS dst_label, count(*)::BIGINT AS n FROM (
  SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS path FROM pages)
"""


def vector_neighbours(spark: SparkSession, d: str) -> DataFrame:
    """The three nearest of each query vector."""
    return vector_graph(spark, d, 3).edges.select("src", "dst")


_SQL_VECTORS = f"""
SELECT {key('vec', 'q')} AS src, {key('vec', 'v')} AS dst FROM (
  SELECT a.vec_id AS q, b.vec_id AS v, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 9) DESC, b.vec_id) AS r
  FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE a.vec_id % 20 = 0) WHERE r <= 3
"""


def _on_commerce(rule: Rule, implied: bool = False) -> Query:
    return violations_of(commerce_graph, rule, implied)


def queries() -> dict[str, Query]:
    return {
        "graph_nodes_profile": nodes_profile, "graph_edges_profile": edges_profile, "graph_attr_profile": attr_profile,
        "match_edge": match_edge, "match_path2": match_path2, "match_fork": match_fork, "match_injective": match_injective, "match_wildcard": match_wildcard,
        "match_cycle": match_cycle, "match_disconnected": match_disconnected, "match_frontier": match_frontier,
        "neighborhood_2hop": neighborhood_2hop, "simulation_candidates": simulation_candidates,
        "violations_local_shipping": _on_commerce(LOCAL_SHIPPING), "violations_functional_brand": _on_commerce(FUNCTIONAL_BRAND, True), "violations_functional_region": _on_commerce(FUNCTIONAL_REGION),
        "violations_cond_brand": _on_commerce(COND_BRAND), "violations_signup": violations_of(activity_graph, SIGNUP), "violations_trust": violations_trust,
        "violations_missing_quality": violations_of(document_graph, MISSING_QUALITY), "violations_dialogue_role": violations_of(dialogue_graph, DIALOGUE_ROLE),
        "violations_summary": violations_summary, "model_check": model_check,
        "canonical_nodes": canonical_nodes, "canonical_edges": canonical_edges, "unit_ranks_example": units_example, "dependency_example": dependency_example,
        "closure_classes": closure_classes, "saturation_facts": saturation_facts, "sat_verdicts": sat_verdicts, "imp_verdicts": imp_verdicts, "chase_verdicts": chase_verdicts,
        "sat_parallel_verdicts": sat_parallel, "imp_parallel_verdicts": imp_parallel, "variants_agree": variants_agree, "model_nodes": model_nodes, "rule_table_components": rule_table_components,
        "minimized_rules": minimized_rules, "mined_rules_fd": mined_rules_fd, "generated_rules_stats": generated_rules_stats, "events_windowed_violations": events_windowed,
        "web_links_profile": web_profile, "vector_neighbours": vector_neighbours, "events_sliding_violations": events_sliding, "events_session_violations": events_session,
        "imp_parallel_variants": imp_parallel_variants, "trap_verdicts": trap_verdicts, "hold_one_out_verdicts": hold_one_out_verdicts, "rule_table_joint": rule_table_joint, "free_classes": free_classes,
        "rule_table_summary": rule_table_summary, "rule_table_violations": rule_table_violations, "obeys_by_rule": obeys_by_rule, "minimized_violations": minimized_violations,
        "violations_fd": _on_commerce(FD_BRAND), "violations_cfd": _on_commerce(CFD_STATUS), "violations_egd": _on_commerce(EGD_SIZE, True), "mined_total_attributes": mined_total, "stream_rule_violations": stream_rule,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "graph_nodes_profile": _SQL_NODES, "graph_edges_profile": _SQL_EDGES, "graph_attr_profile": _SQL_ATTRS,
        "match_edge": f"SELECT {key('customer', 'o_custkey')} AS c, {key('order', 'o_orderkey')} AS o FROM orders",
        "match_path2": f"SELECT {key('customer', 'o_custkey')} AS c, count(*)::BIGINT AS n FROM {_ORDER_SUPP} JOIN orders ON {key('order', 'o_orderkey')} = o GROUP BY 1",
        "match_fork": f"SELECT x, (count(*) * count(*))::BIGINT AS n FROM {_ORDER_PART} GROUP BY x",
        "match_injective": f"SELECT x, (count(*) * (count(*) - 1))::BIGINT AS n FROM {_ORDER_PART} GROUP BY x HAVING count(*) > 1",
        "match_wildcard": f"SELECT x, count(*)::BIGINT AS n FROM (SELECT x, p FROM {_ORDER_PART} UNION ALL SELECT o, s FROM {_ORDER_SUPP}) GROUP BY x",
        "match_cycle": _SQL_CYCLE, "match_disconnected": f"SELECT {key('region', 'r_regionkey')} AS x, {key('nation', 'n_nationkey')} AS y FROM region, nation", "match_frontier": _SQL_FRONTIER,
        "neighborhood_2hop": _SQL_HOPS, "simulation_candidates": _SQL_SIMULATION,
        "violations_local_shipping": _SQL_CYCLE, "violations_functional_brand": _SQL_BRAND,
        "violations_functional_region": f"SELECT {key('nation', 'n_nationkey')} AS x, {key('region', 'n_regionkey')} AS y, {key('region', 'n_regionkey')} AS z FROM nation WHERE n_regionkey <> n_regionkey",
        "violations_cond_brand": _SQL_COND, "violations_signup": _SQL_SIGNUP, "violations_trust": _SQL_TRUST, "violations_missing_quality": _SQL_MISSING, "violations_dialogue_role": _SQL_ROLE,
        "violations_summary": _SQL_SUMMARY, "model_check": _SQL_MODEL,
        "canonical_nodes": _SQL_CANON_NODES, "canonical_edges": _SQL_CANON_EDGES, "unit_ranks_example": _SQL_UNITS, "dependency_example": _SQL_DEPS,
        "closure_classes": _SQL_CLOSURE, "saturation_facts": _SQL_FACTS, "sat_verdicts": _sql_sat_for(), "imp_verdicts": _sql_imp_for(SQL_IMP),
        "chase_verdicts": f"{_sql_sat_for('sat_')} UNION ALL {_sql_imp_for(SQL_IMP, 'imp_')}",
        "sat_parallel_verdicts": f"SELECT v AS variant, case_id, verdict FROM {_values([(v,) for v in PARALLEL])} a(v), ({_sql_sat()}) c",
        "imp_parallel_variants": f"SELECT v AS variant, case_id, verdict FROM {_values([(v,) for v in PARALLEL if v != 'by_host'])} a(v), ({_sql_imp()}) c", "trap_verdicts": _SQL_TRAPS,
        "hold_one_out_verdicts": _sql_held(), "rule_table_joint": _SQL_JOINT, "free_classes": _SQL_FREE,
        "rule_table_summary": f"SELECT * FROM ({_SQL_SUMMARY}) WHERE rule_id IN ('local_shipping', 'functional_brand', 'functional_region', 'cond_brand')",
        "rule_table_violations": f"SELECT 'trust' AS rule_id, x, y FROM ({_SQL_TRUST}) UNION ALL SELECT 'missing_quality', x, x FROM ({_SQL_MISSING})",
        "obeys_by_rule": f"SELECT rule_id, ok FROM ({_SQL_SUMMARY}) WHERE rule_id IN ('local_shipping', 'functional_region')",
        "minimized_violations": f"SELECT 'local_shipping' AS rule_id, count(*)::BIGINT AS n FROM ({_SQL_CYCLE}) HAVING count(*) > 0",
        "violations_fd": _SQL_COND, "violations_cfd": f"SELECT {key('order', 'o_orderkey')} AS x FROM orders WHERE o_orderstatus = 'O' AND o_orderpriority IS DISTINCT FROM '1-URGENT'", "violations_egd": _SQL_EGD,
        "mined_total_attributes": _SQL_TOTAL, "stream_rule_violations": _SQL_STREAM, "vector_neighbours": _SQL_VECTORS,
        "events_sliding_violations": _SQL_SLIDING, "events_session_violations": _SQL_SESSION,
        "imp_parallel_verdicts": _SQL_IMP_PARALLEL,
        "variants_agree": _SQL_VARIANTS, "model_nodes": _SQL_MODEL_NODES, "rule_table_components": _sql_components(), "mined_rules_fd": _sql_fd(),
        "events_windowed_violations": _SQL_WINDOW, "web_links_profile": _SQL_WEB,
    }


__all__ = ["queries", "oracle_sql", "Literal"]
