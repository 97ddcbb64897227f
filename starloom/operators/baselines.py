"""What the star searches are compared with: threshold scan, belief propagation, alternating lists, closure."""

from __future__ import annotations

import itertools
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import ONE, QueryGraph, SearchConfig, StarQuery
from ..sources.graphs import GraphTables
from .bounded import cut, walked
from .general import all_matches, connected_order, cut_top
from .scoring import node_candidates, scored_pairs
from .star import best_per_pivot, expand_pivots, leaf_options, pivot_candidates


def top_entries(rows: DataFrame, n: int, *order) -> DataFrame:
    """The first n rows of a list in order, with their rank; each task keeps n rows at most, the window sees n rows."""
    return rows.orderBy(*order).limit(n).withColumn("rank", F.row_number().over(Window.orderBy(*order)))


def threshold_scan(g: GraphTables, q: QueryGraph, k: int, cfg: SearchConfig = SearchConfig(), first: int | None = None, growth: int = 4, cache: bool = True, edge_lists: bool | None = None, order: str = "bfs") -> tuple[DataFrame, dict]:
    """Sorted lists of node candidates, and of edge candidates where edges differ in score, are read together, to depth k, 4k, 16k ...; every
    entry read is expanded to all its matches, breadth-first along the query.

    Stops when the k-th result beats the sum of the next scores of all lists, or a list has ended. `cache` keeps the scored lists between rounds;
    without it each round scores them again. `growth` 1 reads one more entry of each list a round. edge_lists: read the edges' lists even if all edges score alike.
    order="dfs" is the plain form: lists take turns, and the one entry read is followed to the end of all its matches before the next is read. For small graphs, as a measure of what reading in blocks saves."""
    if order not in ("bfs", "dfs"):
        raise ValueError("order is bfs or dfs")
    kept = cut if cache else lambda x: x
    lists = {n: (kept(node_candidates(g, q.node(n), cfg)), (F.desc("score"), "node_id")) for n in q.names()}
    with_edges = [i for i, e in enumerate(q.edges) if edge_lists or (edge_lists is None and e.like is not None)]
    for i in with_edges:
        e = q.edges[i]
        fits = scored_pairs(g, e, cfg)
        for end, c in ((e.a, "node_id"), (e.b, "nbr")):
            fits = fits.join(lists[end][0].select(F.col("node_id").alias(c)), c, "left_semi")
        lists[i] = (kept(fits.select("node_id", "nbr", F.col("e").alias("score"))), (F.desc("score"), "node_id", "nbr"))
    before, read, found, seen, rounds = dict.fromkeys(lists, 0), {}, None, 0, 0
    turns = itertools.cycle(lists)
    depth = dict.fromkeys(lists, first or max(k, 1)) if order == "bfs" else before | {next(turns): 1}
    while True:
        rounds += 1
        read |= {x: cut(top_entries(rows, depth[x] + 1, *by)) for x, (rows, by) in lists.items() if x not in read or depth[x] > before[x]}
        parts = []
        for x, entries in read.items():
            if depth[x] == before[x]:
                continue
            new = entries.where((F.col("rank") > before[x]) & (F.col("rank") <= depth[x])).drop("rank")
            if isinstance(x, str):
                parts.append(all_matches(g, q, cfg, new, x))
            else:
                parts.append(all_matches(g, q, cfg, None, q.edges[x].a, {x: new.withColumnRenamed("score", "e")}))
        new = cut(reduce(DataFrame.unionByName, parts))
        seen += new.count()
        both = new if found is None else found.unionByName(new)
        found = cut(cut_top(both.distinct(), q, k).drop("rn"))
        ahead = [r["score"] for x, rows in read.items() for r in rows.where(F.col("rank") == depth[x] + 1).select("score").collect()]
        kth = found.orderBy("score").select("score").head() if found.count() >= k else None
        upper = sum(ahead) + (len(q.edges) - len(with_edges)) * cfg.edge_score + sum(ONE - cfg.edge_score for i, e in enumerate(q.edges) if e.like is not None and i not in with_edges)
        if len(ahead) < len(read) or (kth and upper < kth[0]):
            return cut_top(found, q, k), {"depth": max(depth.values()), "rounds": rounds, "partial_matches": seen, "upper": upper, "kth": kth[0] if kth else None}
        before = depth
        if order == "dfs":
            x = next(turns)
            depth = before | {x: before[x] + 1}
        else:
            depth = {x: n * growth if growth > 1 else n + 1 for x, n in before.items()}


def belief_topk(g: GraphTables, q: QueryGraph, k: int, cfg: SearchConfig = SearchConfig(), rounds: int | None = None, beam: int | None = None, damping: float = 0.0) -> DataFrame:
    """Max-sum messages between query nodes, then a beam along the query by score so far and what beliefs promise for the rest.

    `damping` is the share of a round's message that stays from the round before, in whole millionths; it steadies queries with cycles.
    Exact where the query has no cycle, nodes may repeat and nothing is damped; else an approximation whose recall has to be measured."""
    if not 0 <= damping < 1:
        raise ValueError("0 <= damping < 1")
    nodes = {n: cut(node_candidates(g, q.node(n), cfg)) for n in q.names()}
    tree = len(q.edges) == len(q.nodes) - 1
    rounds = rounds or (len(q.nodes) if tree else 3)
    pairs = {}
    for e in q.edges:
        a = scored_pairs(g, e, cfg).select(F.col("node_id").alias("x"), F.col("nbr").alias("y"), "e")
        ok = a.join(nodes[e.a].select(F.col("node_id").alias("x")), "x", "left_semi").join(nodes[e.b].select(F.col("node_id").alias("y")), "y", "left_semi")
        pairs[e.a, e.b] = cut(ok.select("x", "y", "e"))
        pairs[e.b, e.a] = pairs[e.a, e.b].select(F.col("y").alias("x"), F.col("x").alias("y"), "e")
    msg: dict[tuple[str, str], DataFrame | None] = {d: None for d in pairs}
    for _ in range(rounds):
        new = {}
        for u, w in pairs:
            f = nodes[u]
            for t, u2 in pairs:
                if u2 == u and t != w and msg[t, u] is not None:
                    f = f.join(msg[t, u].select("node_id", F.col("value").alias("_v")), "node_id").select("node_id", (F.col("score") + F.col("_v")).alias("score"))
            m = pairs[u, w].join(f.withColumnRenamed("node_id", "x"), "x").groupBy(F.col("y").alias("node_id")).agg(F.max(F.col("score") + F.col("e")).alias("value"))
            if damping and msg[u, w] is not None:
                last = msg[u, w].select("node_id", F.col("value").alias("_last"))
                m = m.join(last, "node_id").select("node_id", F.floor(F.col("value") * (1 - damping) + F.col("_last") * damping + 0.5).cast("long").alias("value"))
            new[u, w] = cut(m)
        msg = new
    order = connected_order(q)
    beam = beam or k * (len(q.nodes) if cfg.injective else 1)

    def promise(rows: DataFrame, done: list[str]) -> DataFrame:
        """Score so far and, for every query edge that leaves the placed nodes, the message over it."""
        rows = rows.withColumn("promise", F.col("score"))
        for u, w in pairs:
            if w in done and u not in done:
                m = msg[u, w].select(F.col("node_id").alias(f"q_{w}"), F.col("value").alias("_v"))
                rows = rows.join(m, f"q_{w}").withColumn("promise", F.col("promise") + F.col("_v")).drop("_v")
        return rows.orderBy(F.desc("promise"), *(f"q_{n}" for n in done)).limit(beam).drop("promise")

    out = promise(nodes[order[0]].select(F.col("node_id").alias(f"q_{order[0]}"), "score"), order[:1])
    for i, n in enumerate(order[1:], 1):
        links = [u for u, w in pairs if w == n and u in order[:i]]
        for j, u in enumerate(links):
            p = pairs[u, n].select(F.col("x").alias(f"q_{u}"), F.col("y").alias(f"q_{n}"), F.col("e").alias("_e"))
            out = out.join(p, [f"q_{u}"] if j == 0 else [f"q_{u}", f"q_{n}"]).withColumn("score", F.col("score") + F.col("_e")).drop("_e")
        own = nodes[n].select(F.col("node_id").alias(f"q_{n}"), F.col("score").alias("_s"))
        out = out.join(own, f"q_{n}").withColumn("score", F.col("score") + F.col("_s")).drop("_s")
        if cfg.injective:
            for m in order[:i]:
                out = out.where(F.col(f"q_{n}") != F.col(f"q_{m}"))
        out = cut(promise(out, order[: i + 1]))
    return cut_top(out.select(*(f"q_{n}" for n in q.names()), "score"), q, k)


def alternating_star_topk(g: GraphTables, star: StarQuery, k: int, cfg: SearchConfig = SearchConfig(), batch: int | None = None) -> tuple[DataFrame, dict]:
    """Pivot and leaf lists are read by turns in growing blocks: pivots read get their best match, leaves read raise their neighbours' bounds.

    Stops when no unread pivot can reach the k-th best match found; then the star search goes on with the pivots read that can. A block is the head of a list, never the whole of it sorted."""
    pivots = cut(pivot_candidates(g, star, cfg))
    leaves = [cut(node_candidates(g, n, cfg, dict(star.weights).get(n.name, ()))) for n in star.leaves]
    depth, rounds = batch or max(4 * k, 64), 0
    while True:
        rounds += 1
        read = top_entries(pivots, depth, F.desc("score"), "pivot").drop("rank")
        best = best_per_pivot(read, leaf_options(g, star, cfg, read, star.may_collide(cfg.injective)), star, cfg)
        best = [(r["pivot"], r["score"]) for r in best.orderBy(F.desc("score"), "pivot").limit(k).collect()]  # k rows
        bound = pivots.join(read.select("pivot"), "pivot", "left_anti")
        for c, e in zip(leaves, star.edges):
            head = cut(top_entries(c, depth + 1, F.desc("score"), "node_id"))
            nxt = head.where(F.col("rank") == depth + 1).select("score").head()
            pushed = scored_pairs(g, e, cfg, False).join(head.where(F.col("rank") <= depth).select(F.col("node_id").alias("nbr"), F.col("score").alias("_f")), "nbr").groupBy(F.col("node_id").alias("pivot")).agg(F.max(F.col("_f") + F.col("e")).alias("_f"))
            floor_ = F.lit(nxt[0] + (cfg.edge_score if e.like is None else ONE) if nxt else -(1 << 60)).cast("long")
            bound = bound.join(pushed, "pivot", "left").select("pivot", (F.col("score") + F.greatest(F.coalesce("_f", floor_), floor_)).alias("score"))
        top = bound.agg(F.max("score")).head()[0]
        if top is None or (len(best) >= k and top < best[-1][1]):
            few = pivots.where(F.col("pivot").isin([p for p, _ in best]))
            return expand_pivots(g, star, k, cfg, few), {"rounds": rounds, "depth": depth}
        depth *= 8


def closure_index(g: GraphTables, hops: int) -> DataFrame:
    """(pivot, at, hops) for all nodes: what a search without it avoids. For small graphs only."""
    return walked(g, g.nodes.select(F.col("node_id").alias("pivot")), hops)
