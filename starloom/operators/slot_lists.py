"""Option lists of a star's leaf slots: pruning, and the best combinations in order."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BITS = 40  # node ids stay below 2^40; a leaf's score with its edge stays below 2^22


def packed(score, node):
    """Score first, then the smaller id, in one long that a hash aggregate can take the maximum of."""
    return F.shiftleft(score, BITS) + (F.lit((1 << BITS) - 1) - node)


def unpacked(p):
    low = F.lit((1 << BITS) - 1)
    return F.shiftright(p, BITS).alias("score"), (low - p.bitwiseAND(low)).alias("leaf")


def prune(options: DataFrame, k: int, s: int, mode: str = "injective") -> DataFrame:
    """options: pivot, slot, leaf, score. Keeps, with a rank l in its slot, what can still enter the k best combinations.

    injective: the k + s - 1 best of each slot. per_list: the k best of each slot. sum: each slot's maximum and, over all slots
    of the pivot, the k - 1 others nearest to their slot's maximum, ties included (for combinations that may repeat a node)."""
    w = Window.partitionBy("pivot", "slot").orderBy(F.desc("score"), "leaf")
    if mode in ("injective", "per_list"):
        return options.withColumn("l", F.row_number().over(w)).where(F.col("l") <= (k + s - 1 if mode == "injective" else k))
    x = options.withColumn("l", F.row_number().over(w)).withColumn("gap", F.max("score").over(Window.partitionBy("pivot", "slot")) - F.col("score"))
    top, rest = x.where("l = 1"), x.where("l > 1").withColumn("r", F.rank().over(Window.partitionBy("pivot").orderBy("gap"))).where(F.col("r") <= k - 1).drop("r")
    return top.unionByName(rest).drop("gap")


def enumerate_best(pivots: DataFrame, lists: DataFrame, slots: int, k: int, injective: bool) -> DataFrame:
    """pivot, leaf_0 .. leaf_(s-1), score: combinations of one option a slot that can be among a pivot's k best.

    A combination of ranks l has at least the product of its ranks combinations no worse (one-to-one: the product of
    max(1, l - s + 1)), so larger products are never built. pivots: pivot, score."""
    out = pivots.select("pivot", F.col("score"), F.lit(1).cast("long").alias("_p"))
    for i in range(slots):
        x = lists.where(F.col("slot") == i).select(F.col("pivot"), F.col("leaf").alias(f"leaf_{i}"), F.col("score").alias("_s"), F.greatest(F.lit(1), F.col("l") - (slots - 1 if injective else 0)).cast("long").alias("_l"))
        out = out.join(x, "pivot").where(F.col("_p") * F.col("_l") <= k)
        if injective:
            out = out.where(F.col(f"leaf_{i}") != F.col("pivot"))
            for j in range(i):
                out = out.where(F.col(f"leaf_{i}") != F.col(f"leaf_{j}"))
        out = out.select("pivot", *(f"leaf_{j}" for j in range(i + 1)), (F.col("score") + F.col("_s")).alias("score"), (F.col("_p") * F.col("_l")).alias("_p"))
    return out.drop("_p")


def lattice_topk(pivots: DataFrame, lists: DataFrame, slots: int, k: int, injective: bool) -> DataFrame:
    """The same per pivot by a heap of rank vectors: pop the best, push its successors. Lists hold at most k + s - 1 options a slot."""

    def run(pdf):
        import heapq

        import pandas as pd

        pivot, base = int(pdf["pivot"].iloc[0]), int(pdf["base"].iloc[0])
        options = [sorted(((-int(r.score), int(r.leaf)) for r in pdf[pdf.slot == i].itertuples())) for i in range(slots)]
        rows = []
        if all(options):
            key = lambda v: (sum(options[i][l][0] for i, l in enumerate(v)), *(options[i][l][1] for i, l in enumerate(v)))
            start = (0,) * slots
            heap, seen = [(key(start), start)], {start}
            while heap and len(rows) < k:
                (minus, *leaves), v = heapq.heappop(heap)
                if not injective or len({pivot, *leaves}) == slots + 1:
                    rows.append((pivot, *leaves, base - minus))
                for i in range(slots):
                    u = (*v[:i], v[i] + 1, *v[i + 1 :])
                    if u[i] < len(options[i]) and u not in seen:
                        seen.add(u)
                        heapq.heappush(heap, (key(u), u))
        return pd.DataFrame(rows, columns=["pivot", *(f"leaf_{i}" for i in range(slots)), "score"])

    joined = lists.join(pivots.select("pivot", F.col("score").alias("base")), "pivot")
    return joined.groupBy("pivot").applyInPandas(run, "pivot long, " + ", ".join(f"leaf_{i} long" for i in range(slots)) + ", score long")


def rescanned(pivots: DataFrame, options: DataFrame, slots: int, k: int, injective: bool) -> DataFrame:
    """The same without lists: all combinations of a pivot are looked at anew for its first match, its second and so on up to k; what list pruning saves."""
    from functools import reduce

    from .bounded import cut

    leaves = [f"leaf_{i}" for i in range(slots)]
    every = pivots.select("pivot", "score")
    for i in range(slots):
        x = options.where(F.col("slot") == i).select("pivot", F.col("leaf").alias(leaves[i]), F.col("score").alias("_s"))
        every = every.join(x, "pivot").withColumn("score", F.col("score") + F.col("_s")).drop("_s")
        if injective:
            for c in ("pivot", *leaves[:i]):
                every = every.where(F.col(c) != F.col(leaves[i]))
    found: list[DataFrame] = []
    for _ in range(k):
        rest = every if not found else every.join(reduce(DataFrame.unionByName, found), ["pivot", *leaves, "score"], "left_anti")
        first = F.struct((-F.col("score")).alias("minus"), *leaves)
        nxt = cut(rest.groupBy("pivot").agg(F.min(first).alias("x")).select("pivot", *(F.col(f"x.{c}").alias(c) for c in leaves), (-F.col("x.minus")).alias("score")))
        if not nxt.limit(1).count():
            break
        found.append(nxt)
    return reduce(DataFrame.unionByName, found) if found else every.select("pivot", *leaves, "score")
