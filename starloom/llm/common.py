"""Helpers shared by the training-data operators."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor sees: the cluster's own setting, or a temporary one in local tests."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        if sc._jsc.sc().getCheckpointDir().isEmpty():
            sc.setCheckpointDir(named)
        return named
    now = sc._jsc.sc().getCheckpointDir()
    if now.isEmpty():
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="starloom-checkpoint-"))
        now = sc._jsc.sc().getCheckpointDir()
    return now.get()


def cut(df: DataFrame) -> DataFrame:
    """Materialise in the shared folder and forget the lineage."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def held_out(doc_id: str = "doc_id"):
    """True for rows that no model may learn from: crc32 of the id's text leaves 2 modulo 4."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def perhaps_in(df: DataFrame, key: str, ids: DataFrame, words: int = 1 << 18) -> tuple[DataFrame, DataFrame]:
    """(rows whose key may be among ids, rows whose key is surely not, null keys left out of both).

    ids: one column, id. Its hashes become a bitmap of 64 bits in each of at most `words` rows, which is all that is broadcast, however many
    ids there are; so rows that a join with ids can't touch need not be shuffled for it."""
    spot = lambda c: (F.pmod(F.xxhash64(c), F.lit(words)), F.shiftrightunsigned(F.xxhash64(c), 58))
    word, bit = spot(F.col("id"))
    bits = ids.where("id is not null").select(word.alias("_word"), bit.alias("_bit")).groupBy("_word").agg(F.expr("bit_or(shiftleft(1L, cast(_bit as int)))").alias("_bits"))
    word, bit = spot(F.col(key).cast("long"))
    x = df.where(F.col(key).isNotNull()).withColumns({"_at": word, "_bit": bit}).join(F.broadcast(cut(bits)), F.col("_at") == F.col("_word"), "left")
    hit = F.expr("coalesce(shiftright(_bits, cast(_bit as int)) & 1L, 0L)")
    return x.where(hit == 1).select(*df.columns), x.where(hit == 0).select(*df.columns)


def components(edges: DataFrame, max_rounds: int = 40) -> DataFrame:
    """(node, component) for every node of an undirected edge list (a, b), component = smallest node reachable.

    Each round takes the smallest label among neighbours, then follows labels one step (pointer jumping), so that
    long chains shorten geometrically. Only joins and sums by key: a hub's rows are split by AQE, minima are combined
    before the shuffle. Nodes without edges do not appear.
    """
    both = cut(
        edges.where("a <> b").select("a", "b").unionByName(edges.where("a <> b").select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
    )
    label = cut(both.groupBy(F.col("a").alias("node")).agg(F.least(F.col("a"), F.min("b")).alias("component")))
    for _ in range(max_rounds):
        near = both.join(label, both.a == label.node).groupBy(F.col("b").alias("to")).agg(F.min("component").alias("offer"))
        lower = cut(
            label.join(near, F.col("node") == F.col("to"), "left").select(
                "node", F.least("component", F.coalesce("offer", "component")).alias("component"), F.col("component").alias("old")
            )
        )
        jump = lower.select(F.col("node").alias("at"), F.col("component").alias("next"))
        after = cut(lower.join(jump, F.col("component") == F.col("at"), "left").select("node", F.coalesce("next", "component").alias("component"), "old"))
        changed = after.where("component <> old").limit(1).count()
        label = after.select("node", "component")
        if not changed:
            return label
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")


def blocked(rows: DataFrame, size: int) -> DataFrame:
    """Split each key's index rows (role 0) and probe rows (role 1) into blocks of about `size`.

    rows: key, role, node, ... Adds bi and bp; every index row meets every probe row of its key in exactly one (key, bi, bp)
    group, and no group holds more than about twice `size` rows, however large the key is.
    """
    n = rows.groupBy("key").agg(
        F.ceil(F.sum(F.when(F.col("role") == 0, 1).otherwise(0)) / size).alias("n_i"), F.ceil(F.sum(F.when(F.col("role") == 1, 1).otherwise(0)) / size).alias("n_p")
    ).where("n_i > 0 and n_p > 0")
    x = rows.join(n, "key")
    mine = F.when(F.col("role") == 0, F.pmod(F.xxhash64("node"), F.col("n_i"))).otherwise(F.pmod(F.xxhash64("node"), F.col("n_p")))
    other = F.when(F.col("role") == 0, F.col("n_p")).otherwise(F.col("n_i"))
    x = x.withColumn("mine", mine).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), other.cast("long") - 1)))
    return x.withColumn("bi", F.when(F.col("role") == 0, F.col("mine")).otherwise(F.col("other"))).withColumn(
        "bp", F.when(F.col("role") == 0, F.col("other")).otherwise(F.col("mine"))
    ).drop("mine", "other", "n_i", "n_p")


def forest(a, b, left, right):
    """Edges (node, root) that connect what the pairs left[a] - right[b] connect, at most one per node."""
    import numpy as np

    ids, flat = np.unique(np.concatenate([left[a], right[b]]), return_inverse=True)
    u, v, root = flat[: len(a)], flat[len(a) :], np.arange(len(ids))
    while True:
        low = np.minimum(root[u], root[v])
        new = root.copy()
        np.minimum.at(new, u, low)
        np.minimum.at(new, v, low)
        new = new[new]
        if (new == root).all():
            break
        root = new
    k = root != np.arange(len(ids))
    return ids[k], ids[root[k]]
