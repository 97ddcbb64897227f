"""Candidates of query nodes: label similarity, kind and cut-off, all as narrow expressions on the node scan."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.similarity import REGISTRY, edit_ratio_sql, sql_text
from ..model import QueryEdge, QueryGraph, QueryNode, SearchConfig
from ..sources.graphs import GraphTables


def shares(total: Column, weights: tuple[float, ...]) -> Column:
    """A part of a score under repeated splits: positive alpha takes floor(alpha x), negative (-0.0 too) the rest. All parts add up exactly."""
    for a in weights:
        cut = F.floor(F.lit(abs(a)) * total + 1e-9).cast("long")
        total = cut if math.copysign(1, a) > 0 else total - cut
    return total


def node_candidates(g: GraphTables, node: QueryNode, cfg: SearchConfig, weights: tuple[float, ...] = ()) -> DataFrame:
    """(node_id, score) of nodes that fit the query node. The kind is filtered before any text is compared."""
    n = g.nodes.where(F.col("node_type") == node.kind) if node.kind else g.nodes
    score = F.lit(cfg.wildcard_score).cast("long") if node.label is None else REGISTRY[node.measure](F.col("label"), node.label)
    out = n.select("node_id", score.alias("score"))
    out = out if node.label is None else out.where(F.col("score") >= cfg.node_cutoff)
    return out.select("node_id", shares(F.col("score"), weights).alias("score")) if weights else out


def all_candidates(g: GraphTables, q: QueryGraph, cfg: SearchConfig) -> DataFrame:
    """(slot, node_id, score) of every query node."""
    parts = [node_candidates(g, n, cfg).select(F.lit(i).alias("slot"), "node_id", "score") for i, n in enumerate(q.nodes)]
    return reduce(DataFrame.unionByName, parts)


def neighbours(g: GraphTables, relation: str | None) -> DataFrame:
    """(node_id, nbr), once each: parallel edges count as their best."""
    a = g.adj.where(F.col("relation") == relation) if relation else g.adj
    a = a.select("node_id", "nbr").where("node_id <> nbr")
    return a if relation else a.distinct()


def scored_pairs(g: GraphTables, e: QueryEdge, cfg: SearchConfig, once: bool = True) -> DataFrame:
    """(node_id, nbr, e): node pairs that fit the query edge from its first end to its second, and the edge's score.

    Parallel edges count as their best (edges of one relation are stored once); with once=False a pair may come several times, which saves a shuffle where only maxima count."""
    a = (g.adj if once else g.raw_adj).where("node_id <> nbr")
    a = a.where(F.col("relation") == e.relation) if e.relation else a
    a = a if e.direction == "both" else a.where(F.col("is_out") == (e.direction == "out"))
    if e.like is None:
        pairs = a.select("node_id", "nbr")
        return (pairs.distinct() if once and not e.relation else pairs).select("node_id", "nbr", F.lit(cfg.edge_score).cast("long").alias("e"))
    a = a.select("node_id", "nbr", REGISTRY[e.measure](F.col("relation"), e.like).alias("e")).where(F.col("e") >= cfg.edge_cutoff)
    return a.groupBy("node_id", "nbr").agg(F.max("e").alias("e")) if once else a


def edge_candidates(g: GraphTables, q: QueryGraph, cfg: SearchConfig) -> DataFrame:
    """(slot, a, b, score) of node pairs that fit a query edge and whose ends fit its nodes."""
    parts = []
    for i, e in enumerate(q.edges):
        a, b = (node_candidates(g, q.node(x), cfg).select(F.col("node_id").alias(k)) for x, k in ((e.a, "a"), (e.b, "b")))
        parts.append(scored_pairs(g, e, cfg).select(F.col("node_id").alias("a"), F.col("nbr").alias("b"), F.col("e").alias("score")).join(a, "a").join(b, "b").select(F.lit(i).alias("slot"), "a", "b", "score"))
    return reduce(DataFrame.unionByName, parts)


def pairs_sql(e: QueryEdge, cfg: SearchConfig) -> str:
    """node_id, nbr, e as SQL."""
    where = ["node_id <> nbr"] + ([f"relation = {sql_text(e.relation)}"] if e.relation else []) + ([f"is_out = {str(e.direction == 'out').lower()}"] if e.direction != "both" else [])
    if e.like is None:
        return f"SELECT DISTINCT node_id, nbr, {cfg.edge_score}::BIGINT AS e FROM adj WHERE {' AND '.join(where)}"
    if e.measure != "edit_ratio":
        raise ValueError("no SQL for this measure")
    score = edit_ratio_sql("relation", sql_text(e.like))
    return f"SELECT node_id, nbr, max({score}) AS e FROM adj WHERE {' AND '.join(where)} GROUP BY node_id, nbr HAVING max({score}) >= {cfg.edge_cutoff}"


def candidates_sql(node: QueryNode, cfg: SearchConfig) -> str:
    where = f"node_type = {sql_text(node.kind)}" if node.kind else "true"
    if node.label is None:
        return f"SELECT node_id, {cfg.wildcard_score}::BIGINT AS score FROM nodes WHERE {where}"
    if node.measure != "edit_ratio":
        raise ValueError("no SQL for this measure")
    return f"SELECT node_id, score FROM (SELECT node_id, {edit_ratio_sql('label', sql_text(node.label))} AS score FROM nodes WHERE {where}) WHERE score >= {cfg.node_cutoff}"
