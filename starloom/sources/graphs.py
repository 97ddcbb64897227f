"""Graphs from the given tables: nodes (node_id, node_type, label, attrs, nums), edges (src, dst, relation, weight), adjacency."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

CODE = {
    "region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "order": 6, "brand": 7, "part_type": 8, "segment": 9, "priority": 10, "document": 11,
    "source": 12, "language": 13, "benchmark": 14, "page": 15, "host": 16, "link": 17, "conversation": 18, "role": 19, "user": 20, "event_type": 21, "vector": 22, "vector_label": 23,
}
BASE = 1_000_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def node_id(kind: str, key):
    return (F.lit(CODE[kind] * BASE) + (F.col(key) if isinstance(key, str) else key)).cast("long")


@dataclass
class GraphTables:
    """raw: the edges as they were read, each possibly several times; searches that only need maxima spare the shuffle that makes them distinct."""

    nodes: DataFrame
    edges: DataFrame
    raw: DataFrame | None = None
    known: dict = field(default_factory=dict)  # figures of the whole graph, once they have been asked for

    @property
    def adj(self) -> DataFrame:
        """Both directions of every edge."""
        return self._both(self.edges)

    @property
    def raw_adj(self) -> DataFrame:
        return self._both(self.edges if self.raw is None else self.raw)

    @staticmethod
    def _both(e: DataFrame) -> DataFrame:
        return e.select(F.col("src").alias("node_id"), F.col("dst").alias("nbr"), "relation", F.lit(True).alias("is_out")).unionByName(
            e.select(F.col("dst").alias("node_id"), F.col("src").alias("nbr"), "relation", F.lit(False).alias("is_out"))
        )


NODE_TABLES = (
    ("region", "region", "r_regionkey", "r_name", None, None), ("nation", "nation", "n_nationkey", "n_name", None, None),
    ("customer", "customer", "c_custkey", "c_name", "c_mktsegment", "c_acctbal"), ("supplier", "supplier", "s_suppkey", "s_name", None, "s_acctbal"),
    ("part", "part", "p_partkey", "p_name", "p_brand", "p_retailprice"), ("order", "orders", "o_orderkey", "o_orderpriority", "o_orderstatus", "o_totalprice"),
)
EDGE_TABLES = (
    ("in_region", "nation", "nation", "n_nationkey", "region", "n_regionkey"), ("cust_nation", "customer", "customer", "c_custkey", "nation", "c_nationkey"),
    ("supp_nation", "supplier", "supplier", "s_suppkey", "nation", "s_nationkey"), ("placed_by", "orders", "order", "o_orderkey", "customer", "o_custkey"),
    ("order_part", "lineitem", "order", "l_orderkey", "part", "l_partkey"), ("order_supp", "lineitem", "order", "l_orderkey", "supplier", "l_suppkey"), ("part_supp", "lineitem", "part", "l_partkey", "supplier", "l_suppkey"),
)


def commerce_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for kind, name, key, label, attr, num in NODE_TABLES:
        attrs = F.create_map(F.lit(attr), F.col(attr)) if attr else F.expr("cast(map() as map<string,string>)")
        nums = F.create_map(F.lit(num), F.col(num)) if num else F.expr("cast(map() as map<string,double>)")
        part = table(spark, sf_dir, name).select(node_id(kind, key).alias("node_id"), F.lit(kind).alias("node_type"), F.col(label).alias("label"), attrs.alias("attrs"), nums.alias("nums"))
        out = part if out is None else out.unionByName(part)
    return out


def build_commerce_graph(spark: SparkSession, sf_dir: str) -> GraphTables:
    edges = raw = None
    for relation, name, a, a_key, b, b_key in EDGE_TABLES:
        part = table(spark, sf_dir, name).select(node_id(a, a_key).alias("src"), node_id(b, b_key).alias("dst"))
        named = [x.select("src", "dst", F.lit(relation).alias("relation"), F.lit(1.0).alias("weight")) for x in (part.distinct() if name == "lineitem" else part, part)]
        edges, raw = named if edges is None else (edges.unionByName(named[0]), raw.unionByName(named[1]))
    return GraphTables(commerce_nodes(spark, sf_dir), edges, raw)


COMMERCE_SQL = "nodes AS (" + " UNION ALL ".join(f"SELECT ({CODE[k] * BASE} + {key})::BIGINT AS node_id, '{k}' AS node_type, {label} AS label FROM {t}" for k, t, key, label, _, _ in NODE_TABLES) + "),\nedges AS (" + " UNION ALL ".join(
    f"SELECT {'DISTINCT ' if t == 'lineitem' else ''}({CODE[a] * BASE} + {ak})::BIGINT AS src, ({CODE[b] * BASE} + {bk})::BIGINT AS dst, '{r}' AS relation FROM {t}" for r, t, a, ak, b, bk in EDGE_TABLES
) + "),\nadj AS (SELECT src AS node_id, dst AS nbr, relation, true AS is_out FROM edges UNION ALL SELECT dst, src, relation, false FROM edges)"


def _values(df: DataFrame, kind: str, column: str) -> DataFrame:
    """Value nodes: keys by the rank of the sorted distinct values. The list of distinct values is ranked, not the rows."""
    v = df.select(F.col(column).alias("v")).where("v is not null").distinct()
    return v.select("v", node_id(kind, F.dense_rank().over(Window.orderBy("v")).cast("long")).alias("node_id"))


def build_content_graph(spark: SparkSession, sf_dir: str) -> GraphTables:
    """Documents, their sources and languages, pages and their hosts, vectors and their labels, conversations and roles."""
    docs, pages, vecs, conv = (table(spark, sf_dir, t) for t in ("documents", "pages", "embeddings", "conversations"))
    pages = pages.withColumn("host", F.regexp_extract("url", "://([^/?#]*)", 1))
    spec = ((docs, "document", "doc_id", "source", "source", "has_source"), (docs, "document", "doc_id", "language", "lang", "in_lang"), (pages, "page", "page_id", "host", "host", "on_host"),
            (vecs, "vector", "vec_id", "vector_label", "label", "labelled"), (conv, "conversation", "conv_id", "role", "role", "spoken_by"))
    nodes = edges = None
    for df, kind, key, value_kind, value, relation in spec:
        v = _values(df, value_kind, value)
        e = df.select(node_id(kind, key).alias("src"), F.col(value).alias("v")).distinct().join(v, "v").select("src", F.col("node_id").alias("dst"), F.lit(relation).alias("relation"), F.lit(1.0).alias("weight"))
        n = v.select("node_id", F.lit(value_kind).alias("node_type"), F.col("v").cast("string").alias("label")).unionByName(df.select(node_id(kind, key).alias("node_id"), F.lit(kind).alias("node_type"), F.lit(None).cast("string").alias("label")).distinct())
        nodes, edges = (n, e) if nodes is None else (nodes.unionByName(n), edges.unionByName(e))
    return GraphTables(nodes.dropDuplicates(["node_id"]), edges)


def build_activity_graph(spark: SparkSession, sf_dir: str) -> GraphTables:
    """Users and the types of events they caused, weighted by how often."""
    ev = table(spark, sf_dir, "events").where("event_type is not null")
    types = _values(ev, "event_type", "event_type")
    e = ev.groupBy("user_id", "event_type").agg(F.count("*").alias("n")).join(types.withColumnRenamed("v", "event_type"), "event_type")
    edges = e.select(node_id("user", "user_id").alias("src"), F.col("node_id").alias("dst"), F.lit("did").alias("relation"), F.col("n").cast("double").alias("weight"))
    users = ev.select(node_id("user", "user_id").alias("node_id"), F.lit("user").alias("node_type"), F.concat(F.lit("user"), F.col("user_id")).alias("label")).distinct()
    return GraphTables(types.select("node_id", F.lit("event_type").alias("node_type"), F.col("v").alias("label")).unionByName(users), edges)


def grow_subgraph(g: GraphTables, hops: int, start_kind: str = "region") -> GraphTables:
    """Nested graphs grown breadth-first: nodes within `hops` of all nodes of one kind, and the edges among them."""
    from ..operators.bounded import cut

    adj = cut(g.adj.select("node_id", "nbr"))
    seen = g.nodes.where(F.col("node_type") == start_kind).select("node_id")
    front = seen
    for _ in range(hops):
        front = cut(adj.join(front, "node_id", "left_semi").select(F.col("nbr").alias("node_id")).distinct().join(seen, "node_id", "left_anti"))
        seen = cut(seen.unionByName(front))
    e = g.edges.join(seen.withColumnRenamed("node_id", "src"), "src", "left_semi").join(seen.withColumnRenamed("node_id", "dst"), "dst", "left_semi")
    return GraphTables(g.nodes.join(seen, "node_id", "left_semi"), e.select(*g.edges.columns))


def read_triples(spark: SparkSession, path: str) -> DataFrame:
    """Edges from lines of subject, relation and object."""
    p = F.split("value", "\t")
    return spark.read.text(path).select(p[0].cast("long").alias("src"), p[2].cast("long").alias("dst"), p[1].alias("relation"), F.lit(1.0).alias("weight"))


def write_triples(g: GraphTables, path: str) -> None:
    g.edges.select(F.concat_ws("\t", F.col("src").cast("string"), "relation", F.col("dst").cast("string"))).write.mode("overwrite").text(path)


def write_graph(g: GraphTables, name: str, buckets: int = 64) -> None:
    """Tables bucketed by node, so that later joins on the node move only the other side."""
    g.nodes.write.mode("overwrite").bucketBy(buckets, "node_id").sortBy("node_id").saveAsTable(f"{name}_nodes")
    g.adj.write.mode("overwrite").bucketBy(buckets, "node_id").sortBy("node_id").saveAsTable(f"{name}_adj")


def write_results(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    df.write.mode("overwrite").format(fmt).save(path)
