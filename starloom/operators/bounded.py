"""Edges that match paths: rounds of score messages from the leaves, or walks from the pivots."""

from __future__ import annotations

import tempfile
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import SearchConfig, StarQuery
from ..sources.graphs import GraphTables
from .scoring import neighbours, node_candidates


def cut(df: DataFrame) -> DataFrame:
    """A reliable checkpoint: each round starts from a table and a lost executor costs no earlier round."""
    spark: SparkSession = df.sparkSession
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="starloom-checkpoint-"))
    return df.checkpoint(eager=True)


def all_pairs(g: GraphTables) -> DataFrame:
    """(node_id, nbr) of the whole graph, made once for rounds and walks."""
    if "pairs" not in g.known:
        g.known["pairs"] = cut(neighbours(g, None))
    return g.known["pairs"]


def decay_of(hops, cfg: SearchConfig):
    return F.element_at(F.array(*(F.lit(v).cast("long") for v in cfg.decay[: cfg.max_hops])), hops)


def seed(g: GraphTables, star: StarQuery, cfg: SearchConfig) -> DataFrame:
    """Messages of hop 0: every leaf candidate at itself."""
    parts = []
    for i, leaf in enumerate(star.leaves):
        c = node_candidates(g, leaf, cfg, dict(star.weights).get(leaf.name, ()))
        parts.append(c.select(F.col("node_id").alias("at"), F.lit(i).alias("slot"), F.col("node_id").alias("origin"), "score", F.lit(0).alias("hops")))
    return reduce(DataFrame.unionByName, parts)


def exchange(fresh: DataFrame, pairs: DataFrame, hop: int) -> DataFrame:
    """What neighbours of the last round's receivers get: one message per receiver, slot and origin."""
    x = fresh.join(pairs, fresh.at == pairs.node_id)
    return x.groupBy(F.col("nbr").alias("at"), "slot", "origin").agg(F.max("score").alias("score")).select("at", "slot", "origin", "score", F.lit(hop).alias("hops"))


def retain(kept: DataFrame, incoming: DataFrame, origins: int | None, hop: int) -> DataFrame:
    """New messages that are among the `origins` best of their receiver and slot. All that is held came over no more hops, so the
    rank by score alone tells whether a new one is beaten in both score and distance. The window's rank limit is applied before the shuffle.
    Without a number of origins every new one stays."""
    both = kept.unionByName(incoming)
    first = both.groupBy("at", "slot", "origin").agg(F.max("score").alias("score"), F.min("hops").alias("hops"))
    if origins is None:
        return first.where(F.col("hops") == hop)
    rank = F.row_number().over(Window.partitionBy("at", "slot").orderBy(F.desc("score"), "origin"))
    return first.withColumn("r", rank).where(F.col("r") <= origins).where(F.col("hops") == hop).drop("r")


def rounds(g: GraphTables, star: StarQuery, cfg: SearchConfig, hops: int | None = None, every: bool = False) -> DataFrame:
    """All messages that are held after the rounds: at, slot, origin, score, hops. every: those of all origins, none dropped."""
    hops = cfg.max_hops if hops is None else hops
    s = len(star.leaves)
    origins = None if every else cfg.backups or (s + 1 if cfg.injective else 2)
    pairs = all_pairs(g)
    kept = fresh = cut(seed(g, star, cfg))
    for h in range(1, hops + 1):
        fresh = cut(retain(kept, exchange(fresh, pairs, h), origins, h))
        kept = kept.unionByName(fresh)
        if cfg.prune == "potential" and h < hops and not every:
            # one that another held message beats in score and in score with its decay is of no more use here; it was passed on already
            d = F.when(F.col("hops") == 0, F.lit(cfg.decay[0])).otherwise(decay_of(F.greatest(F.col("hops"), F.lit(1)), cfg))
            x = kept.withColumn("pot", F.col("score") + d)
            w = Window.partitionBy("at", "slot")
            a, b = F.row_number().over(w.orderBy(F.desc("score"), "origin")), F.row_number().over(w.orderBy(F.desc("pot"), "origin"))
            kept = cut(x.withColumns({"ra": a, "rb": b}).where((F.col("ra") <= origins) | (F.col("rb") <= origins)).select("at", "slot", "origin", "score", "hops"))
    return kept


def message_options(g: GraphTables, star: StarQuery, cfg: SearchConfig, pivots: DataFrame) -> DataFrame:
    """pivot, slot, leaf, score of the options that the messages brought: enough for every pivot's best match."""
    m = rounds(g, star, cfg).where("hops > 0 and origin <> at")
    p = pivots.select(F.col("pivot").alias("at"))
    return m.join(p, "at").select(F.col("at").alias("pivot"), "slot", F.col("origin").alias("leaf"), (F.col("score") + decay_of(F.col("hops"), cfg)).alias("score"))


def walked(g: GraphTables, start: DataFrame, hops: int, goals: DataFrame | None = None) -> DataFrame:
    """pivot, at, hops: nodes within `hops` of each pivot, at the fewest hops; start: pivot. Each round joins only the newest nodes.

    goals: node_id; then only the goals are returned, and a walk goes on only at nodes from which a goal can still be reached."""
    pairs = all_pairs(g)
    if goals is not None:
        reach = [cut(goals.select("node_id").distinct())]
        for _ in range(hops - 1):
            reach.append(cut(reach[-1].unionByName(pairs.join(reach[-1].withColumnRenamed("node_id", "nbr"), "nbr", "left_semi").select("node_id")).distinct()))
    seen = front = cut(start.select("pivot", F.col("pivot").alias("at"), F.lit(0).alias("hops")))
    for h in range(1, hops + 1):
        on = pairs if goals is None else pairs.join(reach[hops - h].withColumnRenamed("node_id", "nbr"), "nbr", "left_semi")
        new = front.join(on, front.at == on.node_id).select("pivot", F.col("nbr").alias("at")).distinct().join(seen.select("pivot", "at"), ["pivot", "at"], "left_anti")
        front = cut(new.select("pivot", "at", F.lit(h).alias("hops")))
        seen = seen.unionByName(front)
    out = seen.where("hops > 0")
    return out if goals is None else out.join(reach[0].withColumnRenamed("node_id", "at"), "at", "left_semi")


def walked_options(g: GraphTables, star: StarQuery, cfg: SearchConfig, pivots: DataFrame, many: bool = True) -> DataFrame:
    """pivot, slot, leaf, score of all leaf candidates within reach of the pivots. many: walks are kept to nodes from which a candidate can be reached."""
    leaves = [node_candidates(g, leaf, cfg, dict(star.weights).get(leaf.name, ())).withColumnRenamed("node_id", "at") for leaf in star.leaves]
    w = walked(g, pivots, cfg.max_hops, reduce(DataFrame.unionByName, (c.select(F.col("at").alias("node_id")) for c in leaves)) if many else None)
    parts = [w.join(c, "at").select("pivot", F.lit(i).alias("slot"), F.col("at").alias("leaf"), (F.col("score") + decay_of(F.col("hops"), cfg)).alias("score")) for i, c in enumerate(leaves)]
    return reduce(DataFrame.unionByName, parts)


def messages_held(messages: DataFrame) -> DataFrame:
    """slot, messages, nodes, most: how many messages are held, at how many nodes, and the most at one node."""
    per = messages.groupBy("at", "slot").agg(F.count("*").alias("n"))
    return per.groupBy("slot").agg(F.sum("n").alias("messages"), F.count("*").alias("nodes"), F.max("n").alias("most"))
