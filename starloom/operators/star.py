"""Star search: best match of each pivot, the k best pivots, then their further matches in order."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import QueryEdge, QueryNode, SearchConfig, StarQuery
from ..sources.graphs import GraphTables
from . import bounded
from .scoring import candidates_sql, node_candidates, pairs_sql, scored_pairs, shares
from .slot_lists import enumerate_best, lattice_topk, packed, prune, rescanned, unpacked


def pivot_candidates(g: GraphTables, star: StarQuery, cfg: SearchConfig) -> DataFrame:
    c = node_candidates(g, star.pivot, cfg, dict(star.weights).get(star.pivot.name, ()))
    return c.select(F.col("node_id").alias("pivot"), "score")


def leaf_pairs(g: GraphTables, star: StarQuery, leaf: QueryNode, edge: QueryEdge, cfg: SearchConfig) -> DataFrame:
    """node_id, nbr, score (leaf and edge) of direct neighbours that fit the leaf; a pair may come several times.

    A variable leaf of any kind is read off the adjacency alone: its nodes are never listed or joined, as both ends of every edge are nodes."""
    pairs, weights = scored_pairs(g, edge, cfg, False), dict(star.weights).get(leaf.name, ())
    if leaf.label is None and leaf.kind is None:
        own = shares(F.lit(cfg.wildcard_score).cast("long"), weights)
        return pairs.select("node_id", "nbr", (own + F.col("e")).alias("score"))
    c = node_candidates(g, leaf, cfg, weights).withColumnRenamed("node_id", "nbr")
    return pairs.join(c, "nbr").select("node_id", "nbr", (F.col("score") + F.col("e")).alias("score"))


def leaf_options(g: GraphTables, star: StarQuery, cfg: SearchConfig, pivots: DataFrame, once: bool = True) -> DataFrame:
    """pivot, slot, leaf, score (leaf and edge) of direct neighbours; pivots: pivot. Only ids and scores are joined.

    once=False: an option may come several times, for those who take maxima."""
    parts = []
    for i, (leaf, edge) in enumerate(zip(star.leaves, star.edges)):
        a = leaf_pairs(g, star, leaf, edge, cfg).join(pivots.select(F.col("pivot").alias("node_id")), "node_id")
        parts.append(a.select(F.col("node_id").alias("pivot"), F.lit(i).alias("slot"), F.col("nbr").alias("leaf"), "score"))
    out = reduce(DataFrame.unionByName, parts)
    return out.groupBy("pivot", "slot", "leaf").agg(F.max("score").alias("score")) if once else out


def pushed_best(g: GraphTables, star: StarQuery, cfg: SearchConfig) -> DataFrame:
    """pivot, score: each slot's best is aggregated at the leaves' neighbours first, whoever they are, and shared by all pivots; for many pivots. Nodes may repeat."""
    out = pivot_candidates(g, star, cfg)
    for leaf, edge in zip(star.leaves, star.edges):
        best = leaf_pairs(g, star, leaf, edge, cfg).groupBy(F.col("node_id").alias("pivot")).agg(F.max("score").alias("_s"))
        out = out.join(best, "pivot").select("pivot", (F.col("score") + F.col("_s")).alias("score"))
    return out


def best_per_pivot(pivots: DataFrame, options: DataFrame, star: StarQuery, cfg: SearchConfig) -> DataFrame:
    """pivot, score: the best match of every pivot that has one.

    Where no two query nodes can take the same data node, the sum of the slots' maxima; else the best one-to-one choice among the s best of each slot."""
    s = len(star.leaves)
    if not star.may_collide(cfg.injective):
        best = options.groupBy("pivot", "slot").agg(F.max("score").alias("score"))
        total = best.groupBy("pivot").agg(F.sum("score").alias("leaves"), F.count("*").alias("n")).where(F.col("n") == s)
        return pivots.join(total, "pivot").select("pivot", (F.col("score") + F.col("leaves")).alias("score"))
    few = bounded.cut(prune(options.where("leaf <> pivot"), 1, s))  # at most s options a slot; read once for every slot
    return enumerate_best(pivots, few, s, 1, True).groupBy("pivot").agg(F.max("score").alias("score"))


def star_top1(g: GraphTables, star: StarQuery, cfg: SearchConfig) -> DataFrame:
    """pivot, score, leaf_i: each pivot's best match, by one packed maximum a slot (nodes may repeat)."""
    pivots = pivot_candidates(g, star, cfg)
    best = leaf_options(g, star, cfg, pivots, False).groupBy("pivot", "slot").agg(F.max(packed(F.col("score"), F.col("leaf"))).alias("p")).select("pivot", "slot", *unpacked(F.col("p")))
    wide = best.groupBy("pivot").pivot("slot", list(range(len(star.leaves)))).agg(F.first("leaf").alias("leaf"), F.first("score").alias("score"))
    s = range(len(star.leaves))
    full = wide.where(reduce(lambda a, b: a & b, (F.col(f"{i}_leaf").isNotNull() for i in s))).join(pivots, "pivot")
    return full.select("pivot", *(F.col(f"{i}_leaf").alias(f"leaf_{i}") for i in s), (F.col("score") + sum((F.col(f"{i}_score") for i in s), F.lit(0))).alias("score"))


def select_pivots(best: DataFrame, k: int) -> DataFrame:
    """The k pivots whose best matches come first; no match of another pivot is among the k best. At most k rows."""
    return best.orderBy(F.desc("score"), "pivot").limit(k).select("pivot")


FEW = 1000  # pivots that are carried as literals of the plan


def star_topk(g: GraphTables, star: StarQuery, k: int, cfg: SearchConfig = SearchConfig(), lattice: str = "relational", access: str = "pull") -> DataFrame:
    """q_<name> for every query node, score and rn of the k best matches, by score and then by ids in the order pivot, leaves.

    Edges match paths of up to cfg.max_hops. Beyond one hop, leaf scores are passed on as messages ("messages") or pivots are walked from ("traverse").
    access: "pull" looks at the pivots' neighbours, "push" aggregates leaf scores at their neighbours first (direct edges, where no two query nodes can collide)."""
    k, collide = max(k, 0), star.may_collide(cfg.injective)
    pivots = pivot_candidates(g, star, cfg)
    if cfg.max_hops == 1 and access == "push" and not collide:
        best = pushed_best(g, star, cfg)
    else:
        if cfg.max_hops == 1:
            options = leaf_options(g, star, cfg, pivots, collide)
        elif cfg.strategy == "traverse":
            options = bounded.walked_options(g, star, cfg, pivots)
        else:
            options = bounded.message_options(g, star, cfg, pivots)
        best = best_per_pivot(pivots, options, star, cfg)
    chosen = select_pivots(best, max(k, 1))
    if k <= FEW:
        few = pivots.where(F.col("pivot").isin([r[0] for r in chosen.collect()]))  # at most FEW ids
    else:
        few = bounded.cut(pivots.join(F.broadcast(chosen), "pivot", "left_semi"))  # at most k rows
    return expand_pivots(g, star, k, cfg, few, lattice)


def expand_pivots(g: GraphTables, star: StarQuery, k: int, cfg: SearchConfig, few: DataFrame, lattice: str = "relational") -> DataFrame:
    """The k best matches of the given pivots (pivot, score): pruned option lists, then combinations in order."""
    s = len(star.leaves)
    lists = leaf_options(g, star, cfg, few) if cfg.max_hops == 1 else bounded.walked_options(g, star, cfg, few, many=False)
    lists = lists.where("leaf <> pivot") if cfg.injective else lists
    if cfg.pruning == "rescan":
        return ranked(rescanned(few, bounded.cut(lists), s, max(k, 1), cfg.injective), star, k)
    lists = bounded.cut(prune(lists, k, s, cfg.pruning))
    make = lattice_topk if lattice == "heap" else enumerate_best
    return ranked(make(few, lists, s, max(k, 1), cfg.injective), star, k)


def ranked(rows: DataFrame, star: StarQuery, k: int) -> DataFrame:
    leaves = [f"leaf_{i}" for i in range(len(star.leaves))]
    top = rows.orderBy(F.desc("score"), "pivot", *leaves).limit(k)
    names = [F.col("pivot").alias(f"q_{star.pivot.name}"), *(F.col(c).alias(f"q_{n.name}") for c, n in zip(leaves, star.leaves))]
    rn = F.row_number().over(Window.orderBy(F.desc("score"), "pivot", *leaves))  # over k rows
    return top.select(*names, "score", rn.cast("long").alias("rn"))


def star_sql(star: StarQuery, k: int, cfg: SearchConfig, graph_sql: str) -> str:
    """The same by joining everything and sorting. Paths beyond one hop grow from the leaf candidates, a hop at a time."""
    ctes = [graph_sql, f"c_p AS ({candidates_sql(star.pivot, cfg)})"]
    names = star.names()
    for i, (leaf, edge) in enumerate(zip(star.leaves, star.edges)):
        ctes.append(f"c_{i} AS ({candidates_sql(leaf, cfg)})")
        if cfg.max_hops == 1:
            ctes.append(f"o_{i} AS (SELECT a.node_id AS pivot, a.nbr AS leaf, c.score + a.e AS s FROM ({pairs_sql(edge, cfg)}) a JOIN c_{i} c ON c.node_id = a.nbr)")
        else:
            ctes.append(f"h_{i}_0 AS (SELECT node_id AS origin, node_id AS spot, 0 AS h FROM c_{i})")
            for h in range(1, cfg.max_hops + 1):
                ctes.append(f"h_{i}_{h} AS (SELECT DISTINCT x.origin, a.nbr AS spot, {h} AS h FROM h_{i}_{h - 1} x JOIN pair a ON a.node_id = x.spot)")
            seen = " UNION ALL ".join(f"SELECT * FROM h_{i}_{h}" for h in range(cfg.max_hops + 1))
            decay = " ".join(f"WHEN {h + 1} THEN {v}" for h, v in enumerate(cfg.decay[: cfg.max_hops]))
            ctes.append(f"o_{i} AS (SELECT m.spot AS pivot, m.origin AS leaf, c.score + CASE m.h {decay} END AS s FROM (SELECT origin, spot, min(h) AS h FROM ({seen}) GROUP BY ALL) m JOIN c_{i} c ON c.node_id = m.origin WHERE m.h > 0)")
    if cfg.max_hops > 1:
        ctes.insert(1, "pair AS (SELECT DISTINCT node_id, nbr FROM adj WHERE node_id <> nbr)")
    s = range(len(star.leaves))
    cols = ["c_p.node_id", *(f"o_{i}.leaf" for i in s)]
    joins = " ".join(f"JOIN o_{i} ON o_{i}.pivot = c_p.node_id" for i in s)
    differ = [f"{a} <> {b}" for x, a in enumerate(cols) for b in cols[:x]] if cfg.injective else ["true"]
    score = " + ".join(["c_p.score", *(f"o_{i}.s" for i in s)])
    picked = ", ".join(f"{c} AS q_{n}" for c, n in zip(cols, names))
    order = "score DESC, " + ", ".join(f"q_{n}" for n in names)
    return "WITH " + ",\n".join(ctes) + f"\nSELECT *, row_number() OVER (ORDER BY {order})::BIGINT AS rn FROM (SELECT {picked}, ({score})::BIGINT AS score FROM c_p {joins} WHERE {' AND '.join(differ)} ORDER BY {order} LIMIT {k})"
