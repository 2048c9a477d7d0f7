"""Property graphs as two tables, and the graphs over the given tables.

``nodes(node_id, label, attrs map<string,string>)`` with tagged constants, ``edges(src, dst, label)`` with distinct rows.  An absent attribute
has no key.  Node ids are ``kind * 2^48 + key``; a node that stands for a text or a name has the key of the smallest row that holds it, so
different texts never share a node.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F, types as T

from ..functions.values import tagged
from ..plans.staging import Staged

KINDS = {k: i + 1 for i, k in enumerate(("region", "nation", "customer", "supplier", "part", "order", "doc", "lang", "source", "page", "site", "path", "turn", "conv", "event", "item", "vec", "text"))}
_EMPTY = "map<string,string>"


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def node_key(kind: str, key: Column) -> Column:
    return (F.lit(KINDS[kind] << 48) + key.cast("bigint")).cast("bigint")


def holder_ids(rows: DataFrame, value: str, owner: Column, name: str) -> DataFrame:
    """(value, name): the smallest owner of each value, which stands for it; counted before it is shuffled."""
    return rows.where(F.col(value).isNotNull()).groupBy(value).agg(F.min(owner).alias(name)).where(F.col(name).isNotNull())


def attributes(df: DataFrame, /, **columns: str | Column) -> Column:
    """Map of tagged constants; nulls are left out."""
    pairs = []
    for name, c in columns.items():
        column = F.col(c) if isinstance(c, str) else c
        kind = df.select(column.alias("c")).schema["c"].dataType
        pairs.append(F.struct(F.lit(name).alias("key"), tagged(column, kind).alias("value")))
    if not pairs:
        return F.create_map().cast(_EMPTY)
    return F.map_from_entries(F.filter(F.array(*pairs), lambda e: e["value"].isNotNull()))


def nodes_of(df: DataFrame, kind: str, key: Column, /, **columns: str | Column) -> DataFrame:
    return df.select(key.alias("node_id"), F.lit(kind).alias("label"), attributes(df, **columns).alias("attrs"))


def edges_of(df: DataFrame, label: str, src: Column, dst: Column, distinct: bool = False) -> DataFrame:
    out = df.select(src.alias("src"), dst.alias("dst"), F.lit(label).alias("label")).where("src is not null and dst is not null")
    return out.distinct() if distinct else out


@dataclass
class PropertyGraph:
    """Nodes and edges.

    ``edge_parts`` keeps each edge label's own table where it is known, so a plan for one label scans only its source; Spark prunes the
    union branches of other labels in any case because the label is a constant there.
    """

    nodes: DataFrame
    edges: DataFrame
    edge_parts: dict[str, DataFrame] | None = None
    node_parts: dict[str, DataFrame] | None = None
    typed_parts: list[tuple[str, str, str, DataFrame]] | None = None  # (source label, edge label, target label, edges) where labels are known beforehand

    @property
    def spark(self) -> SparkSession:
        return self.nodes.sparkSession

    def edges_with(self, label: str | None) -> DataFrame:
        if label is None:
            return self.edges
        if self.edge_parts is not None:
            part = self.edge_parts.get(label)
            return part if part is not None else self.edges.limit(0)
        return self.edges.where(F.col("label") == label)

    def nodes_with(self, label: str | None) -> DataFrame:
        if label is None:
            return self.nodes
        if self.node_parts is not None:
            part = self.node_parts.get(label)
            return part if part is not None else self.nodes.limit(0)
        return self.nodes.where(F.col("label") == label)

    def subgraph(self, node_pred: Column | None = None, edge_pred: Column | None = None) -> PropertyGraph:
        """Nodes that satisfy ``node_pred`` and the edges among them that satisfy ``edge_pred``."""
        nodes = self.nodes if node_pred is None else self.nodes.where(node_pred)
        edges = self.edges if edge_pred is None else self.edges.where(edge_pred)
        if node_pred is not None:
            ids = nodes.select("node_id")
            edges = edges.join(ids.withColumnRenamed("node_id", "src"), "src", "left_semi").join(ids.withColumnRenamed("node_id", "dst"), "dst", "left_semi")
        return PropertyGraph(nodes, edges.select("src", "dst", "label"))

    def long_attributes(self) -> DataFrame:
        return self.nodes.select("node_id", "label", F.explode("attrs").alias("attr", "value"))

    def views(self) -> None:
        """SQL surface: temporary views g_nodes, g_edges, g_attributes."""
        self.nodes.createOrReplaceTempView("g_nodes")
        self.edges.createOrReplaceTempView("g_edges")
        self.long_attributes().createOrReplaceTempView("g_attributes")


def assemble(nodes: list[tuple[str, DataFrame]], edges: list[tuple[str, str, str, DataFrame]]) -> PropertyGraph:
    """A graph from node tables a label and edge tables (source label, edge label, target label, table)."""
    union = lambda parts: reduce(DataFrame.unionByName, parts)

    def grouped(parts: list[tuple[str, DataFrame]]) -> dict[str, DataFrame]:
        out: dict[str, DataFrame] = {}
        for k, df in parts:
            out[k] = out[k].unionByName(df) if k in out else df
        return out

    return PropertyGraph(union([d for _, d in nodes]), union([d for *_, d in edges]), grouped([(e, d) for _, e, _, d in edges]), grouped(nodes), edges)


def commerce_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    t = {n: load_table(spark, sf_dir, n) for n in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")}
    c = F.col
    nodes = [
        ("region", nodes_of(t["region"], "region", node_key("region", c("r_regionkey")), name="r_name")),
        ("nation", nodes_of(t["nation"], "nation", node_key("nation", c("n_nationkey")), name="n_name")),
        ("customer", nodes_of(t["customer"], "customer", node_key("customer", c("c_custkey")), segment="c_mktsegment", acctbal="c_acctbal", name="c_name")),
        ("supplier", nodes_of(t["supplier"], "supplier", node_key("supplier", c("s_suppkey")), acctbal="s_acctbal", name="s_name")),
        ("part", nodes_of(t["part"], "part", node_key("part", c("p_partkey")), name="p_name", brand="p_brand", type="p_type", size="p_size", price="p_retailprice")),
        ("order", nodes_of(t["orders"], "order", node_key("order", c("o_orderkey")), status="o_orderstatus", priority="o_orderpriority",
                           year=F.year("o_orderdate"), totalprice="o_totalprice")),
    ]
    edges = [
        ("nation", "in_region", "region", edges_of(t["nation"], "in_region", node_key("nation", c("n_nationkey")), node_key("region", c("n_regionkey")))),
        ("customer", "in_nation", "nation", edges_of(t["customer"], "in_nation", node_key("customer", c("c_custkey")), node_key("nation", c("c_nationkey")))),
        ("supplier", "in_nation", "nation", edges_of(t["supplier"], "in_nation", node_key("supplier", c("s_suppkey")), node_key("nation", c("s_nationkey")))),
        ("customer", "placed", "order", edges_of(t["orders"], "placed", node_key("customer", c("o_custkey")), node_key("order", c("o_orderkey")))),
        ("order", "contains", "part", edges_of(t["lineitem"], "contains", node_key("order", c("l_orderkey")), node_key("part", c("l_partkey")), True)),
        ("order", "shipped_by", "supplier", edges_of(t["lineitem"], "shipped_by", node_key("order", c("l_orderkey")), node_key("supplier", c("l_suppkey")), True)),
        ("supplier", "supplies", "part", edges_of(t["lineitem"], "supplies", node_key("supplier", c("l_suppkey")), node_key("part", c("l_partkey")), True)),
    ]
    return assemble(nodes, edges)


def document_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    docs = load_table(spark, sf_dir, "documents")
    labels = load_table(spark, sf_dir, "labels").groupBy(F.col("doc_id").alias("l_id")).agg(F.max("quality").alias("quality"), F.max("toxic").alias("toxic"))
    full = docs.join(labels, docs.doc_id == labels.l_id, "left")
    c = F.col
    doc = node_key("doc", c("doc_id"))
    held = docs.where("text is not null and doc_id is not null").select("doc_id", F.sha2("text", 256).alias("h"))
    texts = holder_ids(held, "h", c("doc_id"), "first")
    nodes = [
        ("doc", nodes_of(full, "doc", doc, lang="lang", source="source", n_chars="n_chars", sha=F.sha2("text", 256), quality="quality", toxic="toxic")),
        ("text", texts.select(node_key("text", c("first")).alias("node_id"), F.lit("text").alias("label"), F.create_map(F.lit("sha"), F.concat(F.lit("s:"), "h")).alias("attrs"))),
    ]
    edges = [("doc", "has_text", "text", edges_of(held.join(texts, "h"), "has_text", doc, node_key("text", c("first"))))]
    for kind, edge in (("lang", "in_lang"), ("source", "from_source")):
        names = holder_ids(docs, kind, c("doc_id"), "first")
        nodes.append((kind, nodes_of(names, kind, node_key(kind, c("first")), name=kind)))
        edges.append(("doc", edge, kind, edges_of(docs.select("doc_id", kind).join(names, kind), edge, doc, node_key(kind, c("first")))))
    return assemble(nodes, edges)


def web_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    pages = load_table(spark, sf_dir, "pages")
    c = F.col
    pages = pages.withColumn("site", F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1)).withColumn("lang", F.nullif(F.regexp_extract("html", r'<html[^>]*\blang="([^"]*)"', 1), F.lit(""))).withColumn(
        "url_lang", F.nullif(F.regexp_extract("url", r"[/.](en|fr|de|es)[/.]", 1), F.lit("")))
    found = pages.select("page_id", F.posexplode(F.array_distinct(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), F.lit(1)))).alias("pos", "path"))
    # a path is named by the first place that links to it: page and position, 32 and 16 bits
    place = F.when((c("pos") < 1 << 16) & c("page_id").between(0, (1 << 32) - 1), c("page_id") * (1 << 16) + c("pos")).otherwise(
        F.raise_error(F.lit("a page id of 32 bits and fewer than 65,536 links a page are needed")).cast("bigint"))
    paths = holder_ids(found, "path", place, "first")
    sites = holder_ids(pages.where("site <> ''"), "site", c("page_id"), "first")
    page = node_key("page", c("page_id"))
    nodes = [
        ("page", nodes_of(pages, "page", page, lang="lang", url_lang="url_lang", url="url")),
        ("site", nodes_of(sites, "site", node_key("site", c("first")), name="site")),
        ("path", nodes_of(paths, "path", node_key("path", c("first")), name="path")),
    ]
    edges = [
        ("page", "on_site", "site", edges_of(pages.select("page_id", "site").join(sites, "site"), "on_site", page, node_key("site", c("first")))),
        ("page", "links_to", "path", edges_of(found.join(paths, "path"), "links_to", page, node_key("path", c("first")))),
    ]
    return assemble(nodes, edges)


def dialogue_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Turns and conversations; a turn's key is its conversation times the longest conversation's length plus its number, and has to fit 48 bits."""
    turns = load_table(spark, sf_dir, "conversations")
    c = F.col
    most = turns.agg(F.max("turn").alias("t"), F.min("turn").alias("t0"), F.max("conv_id").alias("c"), F.min("conv_id").alias("c0")).first()
    stride = (most["t"] or 0) + 1
    if min(most["t0"] or 0, most["c0"] or 0) < 0 or ((most["c"] or 0) + 1) * stride > 1 << 48:
        raise ValueError("conversations and turns have to be counted from 0 and fit 48 bits together")
    key = node_key("turn", c("conv_id") * stride + c("turn"))
    follow = turns.select("conv_id", "turn", F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn")).alias("then"))
    nodes = [
        ("turn", nodes_of(turns, "turn", key, role="role", turn="turn")),
        ("conv", nodes_of(turns.select("conv_id").distinct(), "conv", node_key("conv", c("conv_id")))),
    ]
    edges = [
        ("turn", "of_conv", "conv", edges_of(turns, "of_conv", key, node_key("conv", c("conv_id")))),
        ("turn", "next", "turn", edges_of(follow.where("then is not null"), "next", key, node_key("turn", c("conv_id") * stride + c("then")))),
    ]
    return assemble(nodes, edges)


def activity_graph(spark: SparkSession, sf_dir: str, refined: bool = False) -> PropertyGraph:
    """Events of customers; ``refined`` raises the number of labels by (event type, weekday)."""
    events = load_table(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k").cast("int"))
    c = F.col
    key, user = node_key("event", c("event_id")), node_key("customer", c("user_id"))
    label = F.concat_ws("_", F.lit("event"), "event_type", F.dayofweek("ts").cast("string")) if refined else F.lit("event")
    made = events.select(key.alias("node_id"), label.alias("label"), attributes(events, type="event_type", value="value", k="k").alias("attrs"))
    users = nodes_of(events.where("user_id is not null").select("user_id").distinct(), "customer", user)
    did = edges_of(events, "did", user, key)
    then = events.select("event_id", F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("after")).where("after is not null")
    edges = [("customer", "did", "event", did), ("event", "then", "event", edges_of(then, "then", key, node_key("event", c("after"))))]
    out = assemble([("event", made), ("customer", users)], edges)
    return PropertyGraph(out.nodes, out.edges, out.edge_parts) if refined else out  # refined labels are not those of the parts


def vector_graph(spark: SparkSession, sf_dir: str, k: int = 5, every: int = 20, block_bytes: int = 64 << 20) -> PropertyGraph:
    """Vectors, with edges from each whose id is divisible by ``every`` to its ``k`` nearest by exact cosine, ties by id; a zero vector is at cosine 0 to all.

    The queries travel in blocks of bounded bytes, each in one pass over the table; a task keeps ``k`` rows a query.
    """
    import numpy as np
    import pandas as pd

    vectors = load_table(spark, sf_dir, "embeddings").where("vec_id is not null and embedding is not null")
    queries = vectors.where(F.col("vec_id") % every == 0)
    size = queries.agg(F.coalesce(F.sum(F.size("embedding") * 8 + 16), F.lit(0)).alias("b")).first()["b"]
    blocks = max(1, -(-size // block_bytes))

    def unit(x: np.ndarray) -> np.ndarray:
        n = np.linalg.norm(x, axis=1, keepdims=True)
        return x / np.where(n == 0, 1, n)

    parts = []
    for b in range(blocks):
        rows = queries.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b).select("vec_id", "embedding").toPandas()  # one block
        if not len(rows):
            continue
        shipped = spark.sparkContext.broadcast((rows["vec_id"].to_numpy(), unit(np.array(rows["embedding"].tolist(), dtype=np.float64))))

        def near(batches, shipped=shipped):
            ids, qs = shipped.value
            for pdf in batches:
                if not len(pdf):
                    continue
                pdf = pdf.sort_values("vec_id")
                sim = np.round(qs @ unit(np.array(pdf["embedding"].tolist(), dtype=np.float64)).T, 9)
                sim[ids[:, None] == pdf["vec_id"].to_numpy()[None, :]] = -np.inf
                top = np.argsort(-sim, axis=1, kind="stable")[:, :k]
                yield pd.DataFrame({"q": np.repeat(ids, top.shape[1]), "v": pdf["vec_id"].to_numpy()[top].ravel(), "sim": np.take_along_axis(sim, top, 1).ravel()})

        parts.append(Staged(vectors.select("vec_id", "embedding").mapInPandas(near, "q bigint, v bigint, sim double"), "near").df)
    found = reduce(DataFrame.unionByName, parts) if parts else spark.createDataFrame([], "q bigint, v bigint, sim double")
    ranked = found.where(F.col("sim") > float("-inf")).withColumn("r", F.row_number().over(Window.partitionBy("q").orderBy(F.desc("sim"), "v"))).where(F.col("r") <= k)
    nodes = [("vec", nodes_of(vectors, "vec", node_key("vec", F.col("vec_id")), label="label"))]
    return assemble(nodes, [("vec", "near", "vec", edges_of(ranked, "near", node_key("vec", F.col("q")), node_key("vec", F.col("v"))))])


def graph_from_triples(triples: DataFrame, subject: str = "s", predicate: str = "p", obj: str = "o", type_predicate: str = "type") -> PropertyGraph:
    """Triples as a graph: an object that is a subject elsewhere makes an edge, any other an attribute; ``type`` gives the label."""
    t = triples.select(F.col(subject).alias("s"), F.col(predicate).alias("p"), F.col(obj).alias("o")).where("s is not null and p is not null and o is not null").distinct()
    known = t.select(F.col("s").alias("o")).distinct().withColumn("known", F.lit(True))
    split = t.where(F.col("p") != type_predicate).join(known, "o", "left")
    attrs = split.where("known is null").groupBy("s").agg(F.map_from_entries(F.array_sort(F.collect_set(F.struct("p", F.concat(F.lit("s:"), "o").alias("v"))))).alias("attrs"))
    types_ = t.where(F.col("p") == type_predicate).groupBy("s").agg(F.min("o").alias("label"))
    nodes = t.select("s").distinct().join(types_, "s", "left").join(attrs, "s", "left").select(
        F.xxhash64("s").alias("node_id"), F.coalesce("label", F.lit("thing")).alias("label"), F.coalesce("attrs", F.create_map().cast(_EMPTY)).alias("attrs"))
    edges = split.where("known").select(F.xxhash64("s").alias("src"), F.xxhash64("o").alias("dst"), F.col("p").alias("label"))
    return PropertyGraph(nodes, edges)


NODE_SCHEMA = T.StructType([T.StructField("node_id", T.LongType()), T.StructField("label", T.StringType()), T.StructField("attrs", T.MapType(T.StringType(), T.StringType()))])
EDGE_SCHEMA = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("label", T.StringType())])


def read_graph(spark: SparkSession, path: str, fmt: str = "parquet") -> PropertyGraph:
    """A graph written by ``write_graph`` (parquet, orc or json), or hand-made csv/text edge lists: ``path/nodes``, ``path/edges``."""
    if fmt == "text":
        parts = F.split("value", r"\s+")
        edges = spark.read.text(f"{path}/edges").select(parts[0].cast("bigint").alias("src"), parts[1].cast("bigint").alias("dst"), F.coalesce(F.get(parts, F.lit(2)), F.lit("e")).alias("label"))
        ids = edges.select(F.col("src").alias("node_id")).union(edges.select("dst")).distinct()
        return PropertyGraph(ids.select("node_id", F.lit("node").alias("label"), F.create_map().cast(_EMPTY).alias("attrs")), edges)
    if fmt == "csv":
        nodes = spark.read.schema("node_id bigint, label string, attrs string").csv(f"{path}/nodes", header=True)
        return PropertyGraph(nodes.withColumn("attrs", F.from_json("attrs", _EMPTY)), spark.read.schema(EDGE_SCHEMA).csv(f"{path}/edges", header=True))
    return PropertyGraph(spark.read.schema(NODE_SCHEMA).format(fmt).load(f"{path}/nodes"), spark.read.schema(EDGE_SCHEMA).format(fmt).load(f"{path}/edges"))


def write_graph(graph: PropertyGraph, path: str, fmt: str = "parquet") -> None:
    """Nodes, and edges in a folder a label, clustered by source."""
    nodes, edges = graph.nodes, graph.edges.repartition("label", "src").sortWithinPartitions("label", "src")
    if fmt == "csv":
        nodes.withColumn("attrs", F.to_json("attrs")).write.csv(f"{path}/nodes", header=True)
        edges.write.csv(f"{path}/edges", header=True)
        return
    nodes.write.format(fmt).save(f"{path}/nodes")
    edges.write.partitionBy("label").format(fmt).save(f"{path}/edges")


def save_bucketed(graph: PropertyGraph, table: str, buckets: int = 8) -> None:
    """Two edge tables bucketed for joins on the source and on the target."""
    for key in ("src", "dst"):
        graph.edges.write.mode("overwrite").bucketBy(buckets, key).sortBy(key, "label").saveAsTable(f"{table}_by_{key}")
