"""Rules on streams: windows as rule scope, stream-static matching, and satisfiability of an arriving rule set."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, functions as F, types as T
from pyspark.sql.streaming import StreamingQuery

from ..functions.rules import Rule, rules_from_df
from ..functions.values import tagged
from ..operators.matching import holds
from ..operators.reason import Verdict, check_sat
from ..plans.engine import saturate_rule_table
from ..sources.graph import node_key

EVENTS = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()),
                       T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])


def read_events(spark: SparkSession, folder: str, per_trigger: int = 1) -> DataFrame:
    """The events table as a stream of files; time becomes TIMESTAMP, which watermarks need."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def windowed_violations(events: DataFrame, length: str = "1 hour", slide: str | None = None, watermark: str | None = "1 hour",
                        session_gap: str | None = None, event_type: str | None = "signup") -> DataFrame:
    """(window_start, user_id, n_events) of users whose events of one type in one window carry several values.

    The rule: two events of one user in a window have equal values.  Works on a batch table and on a stream (append mode: a window is
    reported when the watermark passes it, later events are dropped).  ``session_gap`` makes session windows.
    """
    rows = events if event_type is None else events.where(F.col("event_type") == event_type)
    if watermark is not None and events.isStreaming:
        rows = rows.withWatermark("ts", watermark)
    window = F.session_window("ts", session_gap) if session_gap else F.window("ts", length, slide) if slide else F.window("ts", length)
    grouped = rows.groupBy(window.alias("w"), "user_id").agg(F.count("*").alias("n_events"), F.min("value").alias("lo"), F.max("value").alias("hi"))
    return grouped.where("lo <> hi").select(F.col("w.start").alias("window_start"), "user_id", "n_events")


def stream_static_violations(events: DataFrame, users: DataFrame, attr: str, allowed: str, user_col: str = "user_id") -> DataFrame:
    """Arriving events of users whose static attribute does not equal ``allowed``; an absent attribute violates."""
    static = users.select(F.col("node_id").alias("__id"), F.element_at("attrs", F.lit(attr)).alias("__value"))
    joined = events.join(static, F.col(user_col) == F.col("__id"), "left")
    return joined.where(~F.coalesce(F.col("__value") == allowed, F.lit(False))).drop("__id", "__value")


def stream_violations(events: DataFrame, users: DataFrame, rule: Rule, within: str = "1 hour", watermark: str | None = "1 hour") -> DataFrame:
    """Violations of ``rule`` by arriving events: (the rule's variables, the time of each event).

    The pattern is a customer with one or two events, ``x-did->y`` and ``x-did->z``, over attributes type, value and k of events and any attribute of customers (``users``: node_id,
    attrs).  Customers are a static table; two events are a stream-stream join on the customer with times at most ``within`` apart.  Works alike on tables and, in append
    mode, on streams, where events later than ``watermark`` are dropped (``late_rows`` counts them).
    """
    centre = [v for v, label in rule.pattern.vars if label == "customer"]
    made = [v for v, label in rule.pattern.vars if label == "event"]
    if len(centre) != 1 or not 1 <= len(made) <= 2 or set(rule.pattern.edges) != {(centre[0], v, "did") for v in made}:
        raise ValueError("a stream rule needs one customer and one or two events that it did")
    x = centre[0]
    used = lambda v: sorted({a for lit in (*rule.premise, *rule.consequence) for w, a in ((lit.lvar, lit.lattr), (lit.rvar, lit.rattr)) if w == v})
    column = {"type": tagged(F.col("event_type"), T.StringType()), "value": tagged(F.col("value"), T.DoubleType()),
              "k": tagged(F.get_json_object("props", "$.k").cast("int"), T.IntegerType())}

    def side(v: str) -> DataFrame:
        rows = events.withWatermark("ts", watermark) if watermark is not None and events.isStreaming else events
        return rows.select(node_key("event", F.col("event_id")).alias(v), node_key("customer", F.col("user_id")).alias(f"__{v}"), F.col("ts").alias(f"{v}_ts"),
                           *[column.get(a, F.lit(None).cast("string")).alias(f"{v}.{a}") for a in used(v)])

    found = side(made[0])
    if len(made) == 2:
        a, b = (F.col(f"{v}_ts") for v in made)
        found = found.join(side(made[1]), (F.col(f"__{made[0]}") == F.col(f"__{made[1]}")) & (b >= a - F.expr(f"interval {within}")) & (b <= a + F.expr(f"interval {within}")))
    static = users.select(F.col("node_id").alias(x), *[F.element_at("attrs", F.lit(a)).alias(f"{x}.{a}") for a in used(x)])
    found = found.join(static, F.col(f"__{made[0]}") == F.col(x))
    for lit in rule.premise:
        found = found.where(holds(lit))
    broken = reduce(lambda p, q: p & q, map(holds, rule.consequence), F.lit(True))
    return found.where(~broken).select(*rule.pattern.names, *[f"{v}_ts" for v in made])


def late_rows(query: StreamingQuery) -> int:
    """Rows that the query's state operators have dropped because they came later than the watermark."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


class RuleStream:
    """Satisfiability of rules that arrive in batches.

    Verdicts do not depend on the order of rules, so a late rule does no harm.  Unsatisfiable is final; satisfiable is provisional.  The rules so
    far are the state, kept as a table; up to ``driver_rules`` of them are decided on the driver, with a trace, more by the table form without gathering them.
    Classes are not kept between batches: each batch saturates anew.
    """

    def __init__(self, spark: SparkSession, path: str, driver_rules: int = 5000):
        self.spark, self.path, self.driver_rules = spark, path, driver_rules
        self.verdict: Verdict | None = None

    def table(self) -> DataFrame:
        return self.spark.read.parquet(self.path).dropDuplicates(["rule_id"])

    def rules(self) -> list[Rule]:
        return rules_from_df(self.table())

    def take(self, batch: DataFrame, batch_id: int) -> None:
        if self.verdict is not None and not self.verdict.answer:
            return
        batch.select("rule_id", "pattern", "premise", "consequence").write.mode("append").parquet(self.path)
        if self.table().count() <= self.driver_rules:
            self.verdict = check_sat(self.rules())
        else:
            fine = saturate_rule_table(self.table()).where("not satisfiable").isEmpty()
            self.verdict = Verdict("satisfiability", fine, "none" if fine else "conflict")

    def start(self, stream: DataFrame, checkpoint: str) -> StreamingQuery:
        return stream.writeStream.foreachBatch(self.take).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
