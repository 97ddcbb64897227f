"""Query templates and experiment workloads on the given tables."""

from __future__ import annotations

import itertools
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import QueryEdge, QueryGraph, QueryNode, SearchConfig, StarQuery
from ..operators import baselines, general, star
from ..sources.graphs import EDGE_TABLES, GraphTables

ORDER, CUSTOMER = QueryNode("order", "order", "1-URGNT"), QueryNode("customer", "customer", "Customer#000000012")
PART, SUPPLIER, NATION = QueryNode("part", "part", "smal ring"), QueryNode("supplier", "supplier", "Supplier#000000007"), QueryNode("nation", "nation", "NATION_7")
ANY_ORDER = QueryNode("order", "order")
E_OC, E_OP, E_OS, E_PS = QueryEdge("order", "customer", "placed_by"), QueryEdge("order", "part", "order_part"), QueryEdge("order", "supplier", "order_supp"), QueryEdge("part", "supplier", "part_supp")
E_CN, E_SN = QueryEdge("customer", "nation", "cust_nation"), QueryEdge("supplier", "nation", "supp_nation")

FOUR_STAR = QueryGraph((ORDER, CUSTOMER, PART, SUPPLIER), (E_OC, E_OP, E_OS))
SIZES = {
    2: QueryGraph((PART, SUPPLIER), (E_PS,)),
    3: QueryGraph((ORDER, PART, SUPPLIER), (E_OP, E_OS)),
    4: FOUR_STAR,
    5: QueryGraph((SUPPLIER, NATION, PART, QueryNode("part2", "part", "large ring"), QueryNode("order", "order", "1-URGNT")), (E_SN, QueryEdge("supplier", "part", "part_supp"), QueryEdge("supplier", "part2", "part_supp"), QueryEdge("supplier", "order", "order_supp"))),
    6: QueryGraph((SUPPLIER, NATION, PART, QueryNode("part2", "part", "large ring"), QueryNode("order", "order", "1-URGNT"), QueryNode("order2", "order", "2-HIGH")), (E_SN, QueryEdge("supplier", "part", "part_supp"), QueryEdge("supplier", "part2", "part_supp"), QueryEdge("supplier", "order", "order_supp"), QueryEdge("supplier", "order2", "order_supp"))),
}
GENERAL = {
    "triangle": QueryGraph((ORDER, PART, SUPPLIER), (E_OP, E_OS, E_PS)),
    "q44": QueryGraph((ORDER, PART, SUPPLIER, CUSTOMER), (E_OP, E_OS, E_PS, E_OC)),
    "q45": QueryGraph((QueryNode("order", "order", "1-URGNT"), QueryNode("order2", "order", "2-HIGH"), PART, SUPPLIER), (E_OP, E_OS, QueryEdge("order2", "part", "order_part"), QueryEdge("order2", "supplier", "order_supp"), E_PS)),
    "q55": QueryGraph((CUSTOMER, ORDER, SUPPLIER, NATION, PART), (E_OC, E_OS, E_SN, E_CN, E_OP)),
    "q56": QueryGraph((CUSTOMER, ORDER, PART, SUPPLIER, NATION), (E_OC, E_OP, E_OS, E_PS, E_CN, E_SN)),
}
# bounded searches: selective leaves, any relation
BOUNDED = QueryGraph((ORDER, QueryNode("nation", "nation", "NATION_7"), QueryNode("part", "part", "smal rin")), (QueryEdge("order", "nation"), QueryEdge("order", "part")))
BOUNDED_CUTOFF = 790_000
# the same, of two to five nodes
BOUNDED_SIZES = {2: QueryGraph(BOUNDED.nodes[:2], BOUNDED.edges[:1]), 3: BOUNDED}
BOUNDED_SIZES[4] = QueryGraph((*BOUNDED.nodes, SUPPLIER), (*BOUNDED.edges, QueryEdge("order", "supplier")))
BOUNDED_SIZES[5] = QueryGraph((*BOUNDED_SIZES[4].nodes, QueryNode("region", "region", "ASIA")), (*BOUNDED_SIZES[4].edges, QueryEdge("order", "region")))
DIRECT = QueryGraph((ORDER, QueryNode("part", "part", "smal rin"), CUSTOMER), (QueryEdge("order", "part"), QueryEdge("order", "customer")))
# edges known by a name that is like theirs
LIKE_STAR = QueryGraph((ORDER, CUSTOMER, PART, SUPPLIER), (QueryEdge("order", "customer", like="placed"), QueryEdge("order", "part", like="order_prt"), QueryEdge("order", "supplier", like="order_suply")))
LIKE_TRIANGLE = QueryGraph((ORDER, PART, SUPPLIER), (QueryEdge("order", "part", like="ordr_part"), QueryEdge("order", "supplier", like="order_suply"), QueryEdge("part", "supplier", like="part_suppl")))
OUTWARD = QueryGraph((ORDER, PART, SUPPLIER), (QueryEdge("order", "part", "order_part", direction="out"), QueryEdge("supplier", "order", "order_supp", direction="in")))
PAGE_STAR = QueryGraph((QueryNode("page", "page"), QueryNode("host", "host", "www.example.com")), (QueryEdge("page", "host", "on_host"),))
DOC_STAR = QueryGraph((QueryNode("document", "document"), QueryNode("source", "source", "src7"), QueryNode("language", "language", "en")), (QueryEdge("document", "source", "has_source"), QueryEdge("document", "language", "in_lang")))
USER_STAR = QueryGraph((QueryNode("user", "user"), QueryNode("event_type", "event_type", "click")), (QueryEdge("user", "event_type", "did"),))


def star_templates(most: int = 50, largest: int = 6) -> list[QueryGraph]:
    """Stars of the schema: a kind of pivot and a multiset of relations at it, up to `largest` nodes, in a fixed order."""
    at: dict[str, list[tuple[str, str]]] = {}
    for relation, _, a, _, b, _ in EDGE_TABLES:
        at.setdefault(a, []).append((relation, b))
        at.setdefault(b, []).append((relation, a))
    out = []
    for size in range(1, largest):
        for pivot in sorted(at):
            for combo in itertools.combinations_with_replacement(sorted(at[pivot]), size):
                leaves = [QueryNode(f"{kind}{i}", kind, "?") for i, (_, kind) in enumerate(combo)]
                out.append(QueryGraph((QueryNode("pivot", pivot), *leaves), tuple(QueryEdge("pivot", n.name, r) for n, (r, _) in zip(leaves, combo))))
    return out[:most]


def instantiate(template: QueryGraph, labels: dict[str, list[str]], seed: int = 0) -> QueryGraph:
    """A template whose leaves get the commonest labels of their kind; every other leaf after the first stays a variable."""
    nodes = []
    for i, n in enumerate(template.nodes):
        have = labels.get(n.kind or "", [])
        nodes.append(QueryNode(n.name, n.kind, have[(seed + i) % len(have)] if n.label == "?" and have and i % 2 else None))
    return QueryGraph(tuple(nodes), template.edges)


def commonest_labels(g: GraphTables, n: int = 5) -> dict[str, list[str]]:
    from pyspark.sql import Window

    c = g.nodes.where("label is not null").groupBy("node_type", "label").agg(F.count("*").alias("n"))
    r = c.withColumn("r", F.row_number().over(Window.partitionBy("node_type").orderBy(F.desc("n"), "label"))).where(F.col("r") <= n)
    out: dict[str, list[str]] = {}
    for x in sorted(r.collect(), key=lambda x: (x["node_type"], x["r"])):  # kinds x n rows
        out.setdefault(x["node_type"], []).append(x["label"])
    return out


METHODS = {
    "star": lambda g, q, k, cfg: (star.star_topk(g, StarQuery.from_graph(q), k, cfg), {}),
    "traverse": lambda g, q, k, cfg: (star.star_topk(g, StarQuery.from_graph(q), k, cfg.with_(strategy="traverse")), {}),
    "alternating": lambda g, q, k, cfg: baselines.alternating_star_topk(g, StarQuery.from_graph(q), k, cfg),
    "threshold": lambda g, q, k, cfg: baselines.threshold_scan(g, q, k, cfg),
    "belief": lambda g, q, k, cfg: (baselines.belief_topk(g, q, k, cfg), {}),
    "exact": lambda g, q, k, cfg: (general.exact_topk(g, q, k, cfg), {}),
    "push": lambda g, q, k, cfg: (star.star_topk(g, StarQuery.from_graph(q), k, cfg, access="push"), {}),
    "rank_join": lambda g, q, k, cfg: (lambda r: (r[0], {"depth": r[1].depth_total, "rounds": r[1].rounds}))(general.topk_search(g, q, k, cfg)),
}


def run_workload(g: GraphTables, queries: dict[str, QueryGraph], method: str, k: int, cfg: SearchConfig = SearchConfig(), cold_runs: int = 1) -> DataFrame:
    """query_id, method, k, d, rows, best, kth, wall_ms, depth, partial_matches of every query. wall_ms: the mean of `cold_runs` runs, none of
    which finds figures or tables of another; it counts candidates, decomposition and the fetch of the k rows."""
    rows = []
    for name, q in queries.items():
        spent = 0.0
        for _ in range(max(1, cold_runs)):
            begun = time.time()
            df, seen = METHODS[method](GraphTables(g.nodes, g.edges, g.raw), q, k, cfg)
            s = [r[0] for r in df.select("score").collect()]  # k rows
            spent += time.time() - begun
        rows.append((name, method, k, cfg.max_hops, len(s), max(s, default=None), min(s, default=None), int(spent * 1000 / max(1, cold_runs)), int(seen.get("depth", 0)), int(seen.get("partial_matches", 0))))
    return g.nodes.sparkSession.createDataFrame(rows, "query_id string, method string, k int, d int, rows int, best long, kth long, wall_ms long, depth long, partial_matches long")


def speedups(runs: DataFrame, baseline: str) -> DataFrame:
    """Each method's speed-up over the baseline on the same query, k and d: its time over the method's."""
    base = runs.where(F.col("method") == baseline).select("query_id", "k", "d", F.col("wall_ms").alias("base_ms"))
    return runs.join(base, ["query_id", "k", "d"]).select("query_id", "k", "d", "method", "wall_ms", F.round(F.col("base_ms") / F.greatest("wall_ms", F.lit(1)), 2).alias("speedup"))


def growth(runs: DataFrame, over: str) -> DataFrame:
    """How a method's time grows from the smallest to the largest value of a parameter ("k", "d"): the factor of each, and the power."""
    ends = runs.groupBy("method").agg(F.min(over).alias("low"), F.max(over).alias("high"), F.min_by("wall_ms", over).alias("from_ms"), F.max_by("wall_ms", over).alias("to_ms"))
    factor = F.col("to_ms") / F.greatest("from_ms", F.lit(1))
    power = F.when(F.col("high") > F.col("low"), F.round(F.ln(factor) / F.ln(F.col("high") / F.col("low")), 3))
    return ends.select("method", "low", "high", F.round(factor, 3).alias("factor"), power.alias("power"))


def depth_grid(g: GraphTables, queries: dict[str, QueryGraph], strategies, ks=(20,), alphas=(0.5,), lam: float = 1.0, cfg: SearchConfig = SearchConfig()) -> DataFrame:
    """query_id, strategy, k, alpha, star, depth for all combinations; strategies that cut a query alike share one pass."""
    out = None
    for name, q in queries.items():
        stats = general.collect_stats(g, q, cfg) if {"peak_balance", "decay_balance"} & set(strategies) else general.no_stats(q)
        same: dict = {}
        for strategy in strategies:
            same.setdefault(general.decompose(q, stats, strategy, lam), []).append(strategy)
        by_cut: dict = {}
        for d, names in same.items():
            by_cut.setdefault((d.pivots, d.stars), (d, []))[1].extend(names)
        for d, names in by_cut.values():
            x = general.depths(g, q, d, tuple(ks), tuple(alphas), cfg).crossJoin(F.broadcast(g.nodes.sparkSession.createDataFrame([(name, n) for n in names], "query_id string, strategy string")))  # a few names
            out = x if out is None else out.unionByName(x)
    return out.select("query_id", "strategy", "k", "alpha", "star", "depth")


def tune_parameters(g: GraphTables, queries: dict[str, QueryGraph], k: int = 20, alphas=tuple(i / 10 for i in range(11)), lams=tuple(i / 10 for i in range(21)), cfg: SearchConfig = SearchConfig()) -> DataFrame:
    """alpha, lam, depth_total over the workload, for the decay-balanced decomposition; lam only changes the decomposition, so one pass over its stars' matches serves all alphas."""
    total: dict = {}
    for n, q in queries.items():
        stats, known = general.collect_stats(g, q, cfg), {}
        for lam in lams:
            d = general.decompose(q, stats, "decay_balance", lam)
            if d not in known:
                rows = general.depths(g, q, d, (k,), tuple(alphas), cfg).groupBy("alpha").agg(F.sum("depth").alias("n")).collect()  # one row an alpha
                known[d] = {r["alpha"]: r["n"] for r in rows}
            for a in alphas:
                total[a, lam] = total.get((a, lam), 0) + known[d][float(a)]
    return g.nodes.sparkSession.createDataFrame([(float(a), float(lam), int(n)) for (a, lam), n in sorted(total.items())], "alpha double, lam double, depth_total long")
