"""Operators around the searches: each entry is a DataFrame function of (spark, sf_dir) and, where SQL can say it, its DuckDB text."""

from __future__ import annotations

import tempfile
import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources import graphs
from ..sources.graphs import COMMERCE_SQL, build_commerce_graph, table

OPS: dict = {}
SQL: dict[str, str] = {}


def op(name: str, sql: str | None = None, graph: bool = False):
    def add(f):
        OPS[name] = f
        if sql:
            SQL[name] = f"WITH {COMMERCE_SQL}\n{sql}" if graph else sql
        return f

    return add


def t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return table(spark, d, name)


def long(c):
    return c.cast("long")


def _scratch(spark: SparkSession) -> str:
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return f"{base or tempfile.mkdtemp(prefix='starloom-')}/scratch-{uuid.uuid4().hex}"


# ---- scans, sinks ----


@op("scan_parquet", "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderkey < 1000 AND o_orderpriority = '1-URGENT'")
def scan_parquet(spark, d):
    return t(spark, d, "orders").where("o_orderkey < 1000 and o_orderpriority = '1-URGENT'").select("o_orderkey", "o_custkey")


@op("scan_text_formats", "SELECT 'csv' AS fmt, c_custkey, c_name, c_nationkey FROM customer UNION ALL SELECT 'json', c_custkey, c_name, c_nationkey FROM customer UNION ALL SELECT 'orc', c_custkey, c_name, c_nationkey FROM customer")
def scan_text_formats(spark, d):
    c, out = t(spark, d, "customer").select("c_custkey", "c_name", "c_nationkey"), None
    for fmt in ("csv", "json", "orc"):
        path = f"{_scratch(spark)}/{fmt}"
        c.write.format(fmt).save(path)
        x = spark.read.schema(c.schema).format(fmt).load(path).select(F.lit(fmt).alias("fmt"), "*")
        out = x if out is None else out.unionByName(x)
    return out


@op("read_triples", "SELECT src, dst, relation FROM edges", graph=True)
def read_triples(spark, d):
    g, path = build_commerce_graph(spark, d), _scratch(spark)
    graphs.write_triples(g, path)
    return graphs.read_triples(spark, path).select("src", "dst", "relation")


@op("write_graph_buckets", "SELECT node_id, count(*)::BIGINT AS n FROM adj GROUP BY node_id", graph=True)
def write_graph_buckets(spark, d):
    name = f"g_{uuid.uuid4().hex}"
    graphs.write_graph(build_commerce_graph(spark, d), name, 8)
    return spark.table(f"{name}_adj").groupBy("node_id").agg(F.count("*").alias("n"))


@op("write_results_formats", "SELECT n_nationkey, n_name FROM nation")
def write_results_formats(spark, d):
    path = _scratch(spark)
    graphs.write_results(t(spark, d, "nation").select("n_nationkey", "n_name"), path, "json")
    return spark.read.schema("n_nationkey int, n_name string").json(path)


@op("grow_subgraph", "SELECT relation, count(*)::BIGINT AS n FROM edges WHERE relation IN ('in_region', 'cust_nation', 'supp_nation') GROUP BY relation", graph=True)
def grow_subgraph(spark, d):
    g = graphs.grow_subgraph(build_commerce_graph(spark, d), 2)
    return g.edges.groupBy("relation").agg(F.count("*").alias("n"))


# ---- projections, filters ----


@op("node_view", "SELECT (5000000000 + p_partkey)::BIGINT AS node_id, upper(p_name) AS label, p_brand AS brand, round(p_retailprice * 100)::BIGINT AS cents FROM part")
def node_view(spark, d):
    n = graphs.commerce_nodes(spark, d).where("node_type = 'part'")
    return n.select("node_id", F.upper("label").alias("label"), F.col("attrs")["p_brand"].alias("brand"), long(F.round(F.col("nums")["p_retailprice"] * 100)).alias("cents"))


@op("edge_view", "SELECT relation, src, dst, src // 1000000000 AS src_code FROM edges WHERE relation = 'supp_nation'", graph=True)
def edge_view(spark, d):
    return build_commerce_graph(spark, d).edges.where("relation = 'supp_nation'").selectExpr("relation", "src", "dst", "src div 1000000000 as src_code")


@op("filter_nodes", "SELECT node_id, label FROM nodes WHERE (node_type IN ('part', 'supplier') AND (label LIKE '%ring' OR regexp_matches(label, '0[37]$'))) OR (node_type = 'region' AND label IS NOT DISTINCT FROM 'ASIA')", graph=True)
def filter_nodes(spark, d):
    n = graphs.commerce_nodes(spark, d)
    kind, label = F.col("node_type"), F.col("label")
    return n.where((kind.isin("part", "supplier") & (label.like("%ring") | label.rlike("0[37]$"))) | ((kind == "region") & label.eqNullSafe("ASIA"))).select("node_id", "label")


@op("filter_attributes", "SELECT (3000000000 + c_custkey)::BIGINT AS node_id FROM customer WHERE c_mktsegment = 'BUILDING' AND c_acctbal BETWEEN 0 AND 5000")
def filter_attributes(spark, d):
    n = graphs.commerce_nodes(spark, d).where("node_type = 'customer'")
    return n.where((F.col("attrs")["c_mktsegment"] == "BUILDING") & F.col("nums")["c_acctbal"].between(0, 5000)).select("node_id")


# ---- joins ----


@op("join_candidates_broadcast", "SELECT a.node_id, a.nbr FROM adj a JOIN nodes n ON n.node_id = a.nbr WHERE n.node_type = 'nation' AND n.label LIKE '%7'", graph=True)
def join_candidates_broadcast(spark, d):
    g = build_commerce_graph(spark, d)
    few = g.nodes.where("node_type = 'nation' and label like '%7'").select(F.col("node_id").alias("nbr"))
    few = F.broadcast(few) if few.count() < 10_000 else few  # checked, else left to the planner
    return g.adj.join(few, "nbr").select("node_id", "nbr")


@op("join_messages", "SELECT b.nbr AS at_node, count(DISTINCT a.nbr)::BIGINT AS origins FROM adj a JOIN adj b ON a.node_id = b.node_id WHERE a.relation = 'supp_nation' AND b.relation = 'supp_nation' AND a.nbr <> b.nbr GROUP BY b.nbr", graph=True)
def join_messages(spark, d):
    a = build_commerce_graph(spark, d).adj.where("relation = 'supp_nation'").select("node_id", "nbr")
    x = a.alias("a").join(a.alias("b").hint("merge"), F.col("a.node_id") == F.col("b.node_id")).where("a.nbr <> b.nbr")
    return x.groupBy(F.col("b.nbr").alias("at_node")).agg(F.count_distinct("a.nbr").alias("origins"))


@op("join_stars", "SELECT o_orderkey, c_custkey, n_name FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey")
def join_stars(spark, d):
    o, c, n = t(spark, d, "orders"), t(spark, d, "customer"), t(spark, d, "nation")
    return o.join(c.hint("shuffle_hash"), o.o_custkey == c.c_custkey).join(n, F.col("c_nationkey") == F.col("n_nationkey")).select("o_orderkey", "c_custkey", "n_name")


@op("score_all_pairs", "SELECT a.r_regionkey AS slot, n.n_nationkey, (levenshtein(a.r_name, n.n_name))::BIGINT AS away FROM region a, nation n")
def score_all_pairs(spark, d):
    """A stated query set (the five slots) against all rows."""
    slots = [(r["r_regionkey"], r["r_name"]) for r in t(spark, d, "region").select("r_regionkey", "r_name").limit(1000).collect()]
    each = F.array(*(F.struct(F.lit(k).cast("int").alias("slot"), F.lit(n).alias("name")) for k, n in slots))
    return t(spark, d, "nation").select("n_nationkey", "n_name", F.explode(each).alias("s")).select("s.slot", "n_nationkey", long(F.levenshtein("s.name", "n_name")).alias("away"))


@op("injective_pairs", "SELECT a.nbr AS x, b.nbr AS y, count(*)::BIGINT AS n FROM adj a JOIN adj b ON a.node_id = b.node_id AND a.relation = 'order_part' AND b.relation = 'order_part' AND a.is_out AND b.is_out AND a.nbr < b.nbr GROUP BY ALL HAVING count(*) > 1", graph=True)
def injective_pairs(spark, d):
    a = build_commerce_graph(spark, d).adj.where("relation = 'order_part' and is_out").select("node_id", "nbr")
    x = a.alias("a").join(a.alias("b"), (F.col("a.node_id") == F.col("b.node_id")) & (F.col("a.nbr") < F.col("b.nbr")))
    return x.groupBy(F.col("a.nbr").alias("x"), F.col("b.nbr").alias("y")).agg(F.count("*").alias("n")).where("n > 1")


@op("nodes_with_leaf", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '2-HIGH')")
def nodes_with_leaf(spark, d):
    o = t(spark, d, "orders").where("o_orderpriority = '2-HIGH'").select(F.col("o_custkey").alias("c_custkey"))
    return t(spark, d, "customer").join(o, "c_custkey", "left_semi").select("c_custkey")


@op("nodes_without_leaf", "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def nodes_without_leaf(spark, d):
    return t(spark, d, "orders").join(t(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey")), "o_orderkey", "left_anti").select("o_orderkey")


@op("frontier_unseen", "SELECT DISTINCT b.nbr AS node_id FROM adj a JOIN adj b ON b.node_id = a.nbr WHERE a.node_id = 1000000000 AND b.nbr <> 1000000000", graph=True)
def frontier_unseen(spark, d):
    adj = build_commerce_graph(spark, d).adj.select("node_id", "nbr")
    seen = adj.where("node_id = 1000000000").select(F.col("nbr").alias("node_id"))
    two = adj.join(seen, "node_id", "left_semi").select(F.col("nbr").alias("node_id")).distinct()
    return two.where("node_id <> 1000000000")


@op("optional_leaf", "SELECT o_orderkey, coalesce(l_partkey, -1) AS l_partkey FROM orders LEFT JOIN (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem WHERE l_partkey % 50 = 0) ON l_orderkey = o_orderkey")
def optional_leaf(spark, d):
    p = t(spark, d, "lineitem").where("l_partkey % 50 = 0").select("l_orderkey", "l_partkey").distinct()
    return t(spark, d, "orders").join(p, F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.coalesce("l_partkey", F.lit(-1).cast("long")).alias("l_partkey"))


@op("result_diff", "SELECT coalesce(a.c_custkey, -1) AS a_key, coalesce(b.o_custkey, -1) AS b_key FROM (SELECT c_custkey FROM customer WHERE c_nationkey < 5) a FULL JOIN (SELECT DISTINCT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT') b ON a.c_custkey = b.o_custkey WHERE a.c_custkey IS NULL OR b.o_custkey IS NULL")
def result_diff(spark, d):
    a = t(spark, d, "customer").where("c_nationkey < 5").select(F.col("c_custkey").alias("a_key"))
    b = t(spark, d, "orders").where("o_orderpriority = '1-URGENT'").select(F.col("o_custkey").alias("b_key")).distinct()
    return a.join(b, F.col("a_key") == F.col("b_key"), "full").where("a_key is null or b_key is null").select(*(F.coalesce(c, F.lit(-1).cast("long")).alias(c) for c in ("a_key", "b_key")))


@op("two_hop_pairs", "SELECT a.src AS x, b.dst AS z FROM edges a JOIN edges b ON b.src = a.dst WHERE a.relation = 'placed_by' AND b.relation = 'cust_nation'", graph=True)
def two_hop_pairs(spark, d):
    e = build_commerce_graph(spark, d).edges
    a, b = e.where("relation = 'placed_by'"), e.where("relation = 'cust_nation'")
    return a.select(F.col("src").alias("x"), F.col("dst").alias("m")).join(b.select(F.col("src").alias("m"), F.col("dst").alias("z")), "m").select("x", "z")


@op("triangles", """WITH op AS MATERIALIZED (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem),
os AS MATERIALIZED (SELECT DISTINCT l_orderkey AS o, l_suppkey AS s FROM lineitem), ps AS MATERIALIZED (SELECT DISTINCT l_partkey AS p, l_suppkey AS s FROM lineitem),
pair AS MATERIALIZED (SELECT op.o, op.p, os.s FROM op JOIN os ON os.o = op.o)
SELECT 6000000000 + pair.o AS o, 5000000000 + pair.p AS p, 4000000000 + pair.s AS s FROM pair JOIN ps ON ps.p = pair.p AND ps.s = pair.s""")
def triangles(spark, d):
    e = build_commerce_graph(spark, d).edges
    a = e.where("relation = 'order_part'").select(F.col("src").alias("o"), F.col("dst").alias("p"))
    b = e.where("relation = 'order_supp'").select(F.col("src").alias("o"), F.col("dst").alias("s"))
    c = e.where("relation = 'part_supp'").select(F.col("src").alias("p"), F.col("dst").alias("s"))
    return a.join(b, "o").join(c, ["p", "s"]).select("o", "p", "s")


@op("four_cycle", "SELECT o_orderkey AS o, c_custkey AS c, s_suppkey AS s, c_nationkey AS n FROM (SELECT DISTINCT l_orderkey, l_suppkey FROM lineitem) JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey AND s_nationkey = c_nationkey")
def four_cycle(spark, d):
    l = t(spark, d, "lineitem").select("l_orderkey", "l_suppkey").distinct()  # noqa: E741
    o, c, s = (t(spark, d, x) for x in ("orders", "customer", "supplier"))
    x = l.join(o, l.l_orderkey == o.o_orderkey).join(c, o.o_custkey == c.c_custkey).join(s, (l.l_suppkey == s.s_suppkey) & (s.s_nationkey == c.c_nationkey))
    return x.select(F.col("o_orderkey").alias("o"), F.col("c_custkey").alias("c"), F.col("s_suppkey").alias("s"), F.col("c_nationkey").alias("n"))


@op("events_within", "SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.event_type = b.event_type AND a.user_id <> b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 MINUTE")
def events_within(spark, d):
    """An interval join by equal buckets of the interval's length: each event also stands in the next bucket."""
    e = t(spark, d, "events").select("event_id", "event_type", "user_id", "ts")
    slot = F.floor(F.unix_timestamp("ts") / 120)
    a = e.select(*(F.col(c).alias(f"a_{c}") for c in e.columns), F.explode(F.array(slot, slot + 1)).alias("slot"))
    b = e.select(*(F.col(c).alias(f"b_{c}") for c in e.columns), slot.alias("slot"))
    on = (a.slot == b.slot) & (a.a_event_type == b.b_event_type) & (F.col("a_user_id") != F.col("b_user_id")) & (F.col("b_ts") > F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr("interval 2 minutes"))
    return a.join(b, on).select(F.col("a_event_id").alias("a_id"), F.col("b_event_id").alias("b_id"))


@op("last_event_before", "SELECT e.event_id, coalesce((SELECT arg_max(p.event_id, (p.ts, p.event_id)) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts < e.ts), -1) AS prev_id FROM events e WHERE e.event_type <> 'purchase'")
def last_event_before(spark, d):
    """As-of join by one sort: the last purchase strictly before each other event of the user, the larger id of equal times."""
    e = t(spark, d, "events")
    key = F.when(F.col("event_type") == "purchase", F.struct("ts", "event_id"))
    by_time = e.groupBy("user_id", "ts").agg(F.max(key).alias("p"))
    w = Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, -1)
    prev = by_time.select("user_id", "ts", F.last("p", ignorenulls=True).over(w).alias("prev"))
    return e.where("event_type <> 'purchase'").join(prev, ["user_id", "ts"]).select("event_id", F.coalesce(F.col("prev.event_id"), F.lit(-1).cast("long")).alias("prev_id"))


@op("best_neighbours_lateral", "SELECT n_nationkey, c_custkey FROM nation, LATERAL (SELECT c_custkey FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 3)")
def best_neighbours_lateral(spark, d):
    n, c = t(spark, d, "nation"), t(spark, d, "customer")
    best = c.where(F.col("c_nationkey") == F.col("n_nationkey").outer()).orderBy(F.desc("c_acctbal"), "c_custkey").limit(3).select("c_custkey")
    return n.lateralJoin(best).select("n_nationkey", "c_custkey")


@op("join_salted", "SELECT s_suppkey, count(*)::BIGINT AS n, sum(l_linenumber)::BIGINT AS lines FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY s_suppkey")
def join_salted(spark, d):
    """Hubs are spread over eight salts; the small side is repeated for each."""
    l = t(spark, d, "lineitem").select("l_suppkey", "l_linenumber", F.pmod(F.xxhash64("l_orderkey"), F.lit(8)).alias("salt"))  # noqa: E741
    s = t(spark, d, "supplier").select("s_suppkey", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(7).cast("long"))).alias("salt"))
    x = l.join(s, (l.l_suppkey == s.s_suppkey) & (l.salt == s.salt)).groupBy("s_suppkey").agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("lines"))
    return x


# ---- aggregates ----


@op("agg_degree", "SELECT node_id, count(*)::BIGINT AS degree, count(DISTINCT nbr)::BIGINT AS distinct_neighbours FROM adj GROUP BY node_id", graph=True)
def agg_degree(spark, d):
    return build_commerce_graph(spark, d).adj.groupBy("node_id").agg(F.count("*").alias("degree"), F.count_distinct("nbr").alias("distinct_neighbours"))


@op("agg_best_leaf", "SELECT c_nationkey, max(c_custkey) AS biggest, arg_max(c_custkey, c_acctbal) AS richest FROM customer GROUP BY c_nationkey")
def agg_best_leaf(spark, d):
    return t(spark, d, "customer").groupBy("c_nationkey").agg(F.max("c_custkey").alias("biggest"), F.max_by("c_custkey", "c_acctbal").alias("richest"))


@op("collect_leaf_lists", "SELECT l_orderkey, array_to_string(list_sort(list(DISTINCT l_partkey)), ',') AS parts FROM lineitem GROUP BY l_orderkey")
def collect_leaf_lists(spark, d):
    x = t(spark, d, "lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_set("l_partkey")).alias("p"))
    return x.select("l_orderkey", F.array_join(F.transform("p", lambda v: v.cast("string")), ",").alias("parts"))


@op("approx_candidates")
def approx_candidates(spark, d):
    return t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.hll_sketch_estimate(F.hll_sketch_agg("l_suppkey")).alias("suppliers"))


@op("score_distribution", "SELECT bucket, count(*)::BIGINT AS n FROM (SELECT least(9, ((greatest(length(p_name), 9) - levenshtein(p_name, 'smal ring')) * 1000000 // greatest(length(p_name), 9)) // 100000)::BIGINT AS bucket FROM part) GROUP BY bucket")
def score_distribution(spark, d):
    from ..functions.similarity import edit_ratio

    return t(spark, d, "part").select(F.least(F.lit(9), F.floor(edit_ratio(F.col("p_name"), "smal ring") / 100000)).cast("long").alias("bucket")).groupBy("bucket").agg(F.count("*").alias("n"))


@op("depth_summary", "SELECT l_suppkey % 5 AS grp, count(*)::BIGINT AS n, round(avg(l_quantity), 6) AS mean, round(stddev_pop(l_quantity), 6) AS deviation FROM lineitem GROUP BY grp")
def depth_summary(spark, d):
    return t(spark, d, "lineitem").groupBy((F.col("l_suppkey") % 5).alias("grp")).agg(F.count("*").alias("n"), F.round(F.avg("l_quantity"), 6).alias("mean"), F.round(F.stddev_pop("l_quantity"), 6).alias("deviation"))


@op("commonest_labels", "SELECT node_type, label, n FROM (SELECT node_type, label, count(*)::BIGINT AS n, row_number() OVER (PARTITION BY node_type ORDER BY count(*) DESC, label) AS r FROM nodes GROUP BY node_type, label) WHERE r <= 5", graph=True)
def commonest_labels(spark, d):
    c = graphs.commerce_nodes(spark, d).groupBy("node_type", "label").agg(F.count("*").alias("n"))
    return c.withColumn("r", F.row_number().over(Window.partitionBy("node_type").orderBy(F.desc("n"), "label"))).where("r <= 5").drop("r")


@op("workload_cube", "SELECT o_orderpriority, o_orderstatus, grouping_id(o_orderpriority, o_orderstatus)::BIGINT AS gid, count(*)::BIGINT AS n FROM orders GROUP BY CUBE (o_orderpriority, o_orderstatus)")
def workload_cube(spark, d):
    return t(spark, d, "orders").cube("o_orderpriority", "o_orderstatus").agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n"))


@op("workload_rollup", "SELECT c_mktsegment, coalesce(c_nationkey, -1) AS c_nationkey, count(*)::BIGINT AS n FROM customer GROUP BY ROLLUP (c_mktsegment, c_nationkey)")
def workload_rollup(spark, d):
    return t(spark, d, "customer").rollup("c_mktsegment", "c_nationkey").agg(F.count("*").alias("n")).select("c_mktsegment", F.coalesce("c_nationkey", F.lit(-1)).alias("c_nationkey"), "n")


@op("grouping_sets_report", "SELECT p_brand, p_type, count(*)::BIGINT AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type))")
def grouping_sets_report(spark, d):
    p = t(spark, d, "part")
    return p.groupingSets([[p.p_brand], [p.p_type]], p.p_brand, p.p_type).agg(F.count("*").alias("n"))


@op("slots_to_columns", "SELECT l_orderkey, sum(CASE WHEN l_returnflag = 'A' THEN 1 ELSE 0 END)::BIGINT AS a, sum(CASE WHEN l_returnflag = 'N' THEN 1 ELSE 0 END)::BIGINT AS n, sum(CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END)::BIGINT AS r FROM lineitem GROUP BY l_orderkey")
def slots_to_columns(spark, d):
    x = t(spark, d, "lineitem").groupBy("l_orderkey").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count("l_linenumber"))
    return x.toDF("l_orderkey", "a", "n", "r").fillna(0)


@op("melt_scores", "SELECT s_suppkey, 'nation' AS what, s_nationkey::BIGINT AS v FROM supplier UNION ALL SELECT s_suppkey, 'len', length(s_name)::BIGINT FROM supplier")
def melt_scores(spark, d):
    s = t(spark, d, "supplier").select("s_suppkey", long(F.col("s_nationkey")).alias("nation"), long(F.length("s_name")).alias("len"))
    return s.unpivot("s_suppkey", ["nation", "len"], "what", "v")


# ---- windows, sorts, sets ----


@op("rank_in_slot", "SELECT c_custkey, rank() OVER w AS rk, dense_rank() OVER w AS drk, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS tile, round(percent_rank() OVER w, 9) AS pr FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)")
def rank_in_slot(spark, d):
    w = Window.partitionBy("c_nationkey").orderBy("c_mktsegment")
    return t(spark, d, "customer").select("c_custkey", long(F.rank().over(w)).alias("rk"), long(F.dense_rank().over(w)).alias("drk"), long(F.ntile(4).over(Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey"))).alias("tile"), F.round(F.percent_rank().over(w), 9).alias("pr"))


@op("score_drop", "SELECT o_orderkey, o_custkey, coalesce(o_orderkey - lag(o_orderkey) OVER w, -1) AS drop_, coalesce(lead(o_orderkey) OVER w, -1) AS nxt, first_value(o_orderkey) OVER w AS head FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)")
def score_drop(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    k = F.col("o_orderkey")
    return t(spark, d, "orders").select("o_orderkey", "o_custkey", F.coalesce(k - F.lag(k).over(w), F.lit(-1).cast("long")).alias("drop_"), F.coalesce(F.lead(k).over(w), F.lit(-1).cast("long")).alias("nxt"), F.first(k).over(w).alias("head"))


@op("running_bound", "SELECT event_id, min(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS low, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS hour_n FROM events")
def running_bound(spark, d):
    w = Window.partitionBy("user_id")
    return t(spark, d, "events").select("event_id", F.min("event_id").over(w.orderBy("ts", "event_id").rowsBetween(-2, 0)).alias("low"), F.count("*").over(w.orderBy(F.unix_timestamp("ts")).rangeBetween(-3600, 0)).alias("hour_n"))


@op("topk_rows", "SELECT p_partkey, p_size FROM part ORDER BY p_size DESC, p_partkey LIMIT 10 OFFSET 5")
def topk_rows(spark, d):
    return t(spark, d, "part").select("p_partkey", "p_size").orderBy(F.desc("p_size"), "p_partkey").offset(5).limit(10)


@op("global_sort", "SELECT s_suppkey, s_name FROM supplier ORDER BY s_name DESC")
def global_sort(spark, d):
    return t(spark, d, "supplier").select("s_suppkey", "s_name").orderBy(F.desc("s_name"))


@op("topk_per_group", "SELECT p_brand, p_partkey FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_size DESC, p_partkey) AS r FROM part) WHERE r <= 3")
def topk_per_group(spark, d):
    r = F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_size"), "p_partkey"))
    return t(spark, d, "part").withColumn("r", r).where("r <= 3").select("p_brand", "p_partkey")


@op("set_operations", "SELECT 'i' AS k, x FROM (SELECT l_partkey AS x FROM lineitem INTERSECT SELECT l_suppkey FROM lineitem) UNION ALL SELECT 'e', x FROM (SELECT p_partkey AS x FROM part EXCEPT ALL SELECT DISTINCT l_partkey FROM lineitem) UNION ALL SELECT 'u', x FROM (SELECT c_nationkey::BIGINT AS x FROM customer UNION SELECT s_nationkey FROM supplier)")
def set_operations(spark, d):
    l = t(spark, d, "lineitem")  # noqa: E741
    i = l.select(F.col("l_partkey").alias("x")).intersect(l.select("l_suppkey")).select(F.lit("i").alias("k"), "x")
    e = t(spark, d, "part").select(F.col("p_partkey").alias("x")).exceptAll(l.select("l_partkey").distinct()).select(F.lit("e").alias("k"), "x")
    u = t(spark, d, "customer").select(long(F.col("c_nationkey")).alias("x")).union(t(spark, d, "supplier").select(long(F.col("s_nationkey")))).dropDuplicates().select(F.lit("u").alias("k"), "x")
    return i.unionByName(e).unionByName(u)


# ---- scalar functions ----


@op("fn_string", "SELECT p_partkey, lower(trim(p_name)) AS a, split_part(p_name, ' ', 1) AS b, substr(p_name, 2, 3) AS c, regexp_extract(p_brand, '[0-9]+') AS e, concat_ws('-', p_brand, p_type) AS f, translate(p_name, 'aeiou', '12345') AS g, levenshtein(p_name, p_brand)::BIGINT AS h FROM part")
def fn_string(spark, d):
    return t(spark, d, "part").select("p_partkey", F.lower(F.trim("p_name")).alias("a"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("b"), F.substring("p_name", 2, 3).alias("c"), F.regexp_extract("p_brand", "[0-9]+", 0).alias("e"), F.concat_ws("-", "p_brand", "p_type").alias("f"), F.translate("p_name", "aeiou", "12345").alias("g"), long(F.levenshtein("p_name", "p_brand")).alias("h"))


@op("fn_date", "SELECT o_orderkey, year(o_orderdate)::BIGINT AS y, date_diff('day', o_orderdate::DATE, DATE '1998-01-01')::BIGINT AS days, month(o_orderdate + INTERVAL 2 MONTH)::BIGINT AS later, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS start FROM orders")
def fn_date(spark, d):
    x = F.col("o_orderdate")
    return t(spark, d, "orders").select("o_orderkey", long(F.year(x)).alias("y"), long(F.datediff(F.lit("1998-01-01").cast("date"), x)).alias("days"), long(F.month(F.add_months(x, 2))).alias("later"), F.date_format(F.date_trunc("month", x), "yyyy-MM-dd").alias("start"))


@op("fn_math", "SELECT l_orderkey, l_linenumber, floor(l_extendedprice)::BIGINT AS a, (l_orderkey // 7)::BIGINT AS b, (l_orderkey % 7)::BIGINT AS c, round(ln(l_quantity + 1), 6) AS e, greatest(l_partkey, l_suppkey) AS f, abs(l_partkey - l_suppkey) AS g FROM lineitem")
def fn_math(spark, d):
    return t(spark, d, "lineitem").selectExpr("l_orderkey", "l_linenumber", "cast(floor(l_extendedprice) as bigint) a", "l_orderkey div 7 b", "pmod(l_orderkey, 7) c", "round(ln(l_quantity + 1), 6) e", "greatest(l_partkey, l_suppkey) f", "abs(l_partkey - l_suppkey) g")


@op("fn_array", "SELECT p_partkey, len(string_split(p_name, ' '))::BIGINT AS n, array_to_string(list_transform(string_split(p_name, ' '), lambda x: upper(x)), '|') AS up, len(list_filter(range(1, p_size + 1), lambda x: x % 3 = 0))::BIGINT AS thirds, list_sum(range(1, p_size + 1))::BIGINT AS total FROM part")
def fn_array(spark, d):
    s = F.sequence(F.lit(1), F.col("p_size"))
    return t(spark, d, "part").select("p_partkey", long(F.size(F.split("p_name", " "))).alias("n"), F.array_join(F.transform(F.split("p_name", " "), F.upper), "|").alias("up"), long(F.size(F.filter(s, lambda x: x % 3 == 0))).alias("thirds"), F.aggregate(s, F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))


@op("fn_map", "SELECT c_custkey, c_mktsegment AS seg, (CASE WHEN c_acctbal > 0 THEN 1 ELSE 0 END)::BIGINT AS positive FROM customer")
def fn_map(spark, d):
    n = graphs.commerce_nodes(spark, d).where("node_type = 'customer'")
    keep = F.map_filter("nums", lambda k, v: v > 0)
    return n.select((F.col("node_id") - 3_000_000_000).alias("c_custkey"), F.element_at("attrs", "c_mktsegment").alias("seg"), long(F.size(F.map_keys(keep))).alias("positive"))


@op("fn_json", "SELECT event_id, CAST(props->>'k' AS BIGINT) AS k, props->>'k' AS k_text FROM events")
def fn_json(spark, d):
    return t(spark, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"), F.get_json_object("props", "$.k").alias("k_text"))


@op("fn_sample", "SELECT p_partkey FROM part ORDER BY (p_partkey * 7919) % 10007, p_partkey LIMIT 200")
def fn_sample(spark, d):
    return t(spark, d, "part").orderBy(F.pmod(F.col("p_partkey") * 7919, F.lit(10007)), "p_partkey").limit(200).select("p_partkey")


@op("sql_surface", "WITH big AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey) SELECT c_custkey, n::BIGINT AS n FROM customer JOIN big ON o_custkey = c_custkey WHERE n > (SELECT avg(n) FROM big) AND c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 1)")
def sql_surface(spark, d):
    for name in ("orders", "customer", "nation"):
        t(spark, d, name).createOrReplaceTempView(f"sl_{name}")
    return spark.sql("WITH big AS (SELECT o_custkey, count(*) AS n FROM sl_orders GROUP BY o_custkey) SELECT c_custkey, n FROM sl_customer JOIN big ON o_custkey = c_custkey WHERE n > (SELECT avg(n) FROM big) AND c_nationkey IN (SELECT n_nationkey FROM sl_nation WHERE n_regionkey = 1)")


@op("page_links", "SELECT page_id, count(*)::BIGINT AS links FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS h FROM pages) GROUP BY page_id")
def page_links(spark, d):
    return t(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("h")).groupBy("page_id").agg(F.count("*").alias("links"))


@op("tokens_tf", "SELECT item_id, w, count(*)::BIGINT AS tf FROM (SELECT item_id, unnest(string_split(lower(text), ' ')) AS w FROM benchmark) GROUP BY item_id, w")
def tokens_tf(spark, d):
    return t(spark, d, "benchmark").select("item_id", F.explode(F.split(F.lower("text"), " ")).alias("w")).groupBy("item_id", "w").agg(F.count("*").alias("tf"))


@op("sim_tfidf", "WITH tf AS (SELECT item_id, w, count(*)::BIGINT AS tf FROM (SELECT item_id, unnest(string_split(lower(text), ' ')) AS w FROM benchmark) GROUP BY item_id, w), df AS (SELECT w, count(*) AS df FROM tf GROUP BY w), n AS (SELECT count(DISTINCT item_id) AS n FROM tf) SELECT item_id, sum(round(tf * ln(n::DOUBLE / df) * 1000)::BIGINT)::BIGINT AS weight FROM tf JOIN df USING (w), n GROUP BY item_id")
def sim_tfidf(spark, d):
    tf = tokens_tf(spark, d)
    n = t(spark, d, "benchmark").select(F.count_distinct("item_id")).head()[0]
    df = tf.groupBy("w").agg(F.count("*").alias("df"))
    return tf.join(df, "w").groupBy("item_id").agg(F.sum(long(F.round(F.col("tf") * F.log(F.lit(float(n)) / F.col("df")) * 1000))).alias("weight"))


# ---- user functions ----


@op("py_similarity", "SELECT p_partkey, (CASE WHEN p_name LIKE 's%' THEN 1000000 ELSE 0 END)::BIGINT AS score FROM part")
def py_similarity(spark, d):
    @F.pandas_udf("long")
    def starts(s: pd.Series) -> pd.Series:
        return s.str.startswith("s").fillna(False).astype("int64") * 1_000_000

    return t(spark, d, "part").select("p_partkey", starts("p_name").alias("score"))


@op("topk_merge", "SELECT c_nationkey, sum(c_custkey)::BIGINT AS top3 FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey DESC) AS r FROM customer) WHERE r <= 3 GROUP BY c_nationkey")
def topk_merge(spark, d):
    @F.pandas_udf("long")
    def top3(v: pd.Series) -> int:
        return int(v.nlargest(3).sum())

    return t(spark, d, "customer").groupBy("c_nationkey").agg(top3("c_custkey").alias("top3"))


@op("expand_lattice", "SELECT n_nationkey, a::INT AS a, b::INT AS b FROM nation, range(1, 4) x(a), range(1, 4) y(b) WHERE a * b <= 3")
def expand_lattice(spark, d):
    """Rank vectors whose product is at most k, as a table function beside each row."""

    @F.udtf(returnType="a int, b int")
    class Lattice:
        def eval(self, k: int):
            for a in range(1, k + 1):
                for b in range(1, k // a + 1):
                    yield a, b

    spark.udtf.register("starloom_lattice", Lattice)
    t(spark, d, "nation").createOrReplaceTempView("sl_nation_l")
    return spark.sql("SELECT n_nationkey, a, b FROM sl_nation_l, LATERAL starloom_lattice(3)")
