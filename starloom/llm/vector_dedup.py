"""Embedding near-duplicates: an inverted multi-index of two codebooks, nearest cells first, then exact verification.

Vectors that are null, empty, zero or hold null or non-finite components, and rows without a label or an id, link with nothing and keep their own id. Rows
that repeat a vector are one node; rows that repeat an id share its class, each with its own links; an empty table gives no rows; other columns aren't read."""

from __future__ import annotations

import heapq
from statistics import NormalDist

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import blocked, components, cut, forest, table


def codebook(x: np.ndarray, k: int, rounds: int = 12, seed: int = 42) -> np.ndarray:
    """k-means centres of the sample's rows."""
    rng = np.random.default_rng(seed)
    c = x[rng.choice(len(x), min(k, len(x)), replace=False)].copy()
    for _ in range(rounds):
        near = np.argmin((c * c).sum(1) - 2 * x @ c.T, axis=1)
        for j in range(len(c)):
            if (near == j).any():
                c[j] = x[near == j].mean(0)
    return c


def bounds(x: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nearest centre of each row, and to each centre's cell the squared distance of the plane that separates it."""
    d = (x * x).sum(1)[:, None] + (c * c).sum(1) - 2 * x @ c.T
    near = np.argmin(d, axis=1)
    apart = np.sqrt(np.maximum(((c[:, None] - c) ** 2).sum(2), 1e-18))
    h = np.maximum(d - d[np.arange(len(x)), near][:, None], 0) / (2 * apart[near])
    h[np.arange(len(x)), near] = 0
    return near, h * h


def reach(cosine: float, dim: int, target_recall: float) -> float:
    """Squared distance up to which cells are visited. At recall 1 the bound holds for every pair with this cosine; below it,
    such a pair's difference is taken to point anywhere alike, so that its share along a plane's normal is about normal."""
    apart = 2 * (1 - cosine)
    if target_recall >= 1:
        return apart * (1 + 1e-9)
    z = NormalDist().inv_cdf(1 - (1 - target_recall) / 4)
    return min(apart * (1 + 1e-9), z * z * apart / dim)


def nearest_cells(one: np.ndarray, other: np.ndarray, limit: float):
    """Pairs (i, j) in rising order of one[i] + other[j], up to `limit`: a queue over two sorted lists, in which a pair follows
    once its neighbours towards both starts are out."""
    a, b = np.argsort(one, kind="stable"), np.argsort(other, kind="stable")
    x, y = one[a].tolist(), other[b].tolist()
    queue, done = [(x[0] + y[0], 0, 0)], [0] * (len(x) + 1)  # done[r]: columns taken of row r
    while queue and queue[0][0] <= limit:
        _, r, c = heapq.heappop(queue)
        yield int(a[r]), int(b[c])
        done[r] = c + 1
        if c + 1 < len(y) and (r == 0 or done[r - 1] > c + 1):
            heapq.heappush(queue, (x[r] + y[c + 1], r, c + 1))
        if r + 1 < len(x) and done[r + 1] == c:
            heapq.heappush(queue, (x[r + 1] + y[c], r + 1, c))


def can_link() -> Column:
    """Whether a row has an id, a label and a vector that can link: not null, not empty, finite in all components, not zero. Never null."""
    e = F.col("embedding")
    finite = F.forall(e, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v.cast("double")) < float("inf")))
    return F.coalesce(F.col("vec_id").isNotNull() & F.col("label").isNotNull() & e.isNotNull() & (F.size(e) > 0) & finite & F.exists(e, lambda v: v != 0), F.lit(False))


def valid_vectors(vectors: DataFrame) -> DataFrame:
    return vectors.select("vec_id", "embedding", "label").where(can_link())


def hashed(vectors: DataFrame) -> DataFrame:
    """With 128 bits of each vector's hash, by which copies are known: joins move those, not the vectors."""
    return vectors.withColumns({"h1": F.xxhash64("embedding"), "h2": F.xxhash64(F.lit(1), F.col("embedding"))})


def links(vectors: DataFrame, cosine: float = 0.93, target_recall: float = 0.9999, sample: int = 8192, cell_size: int = 2048, block: int = 2048) -> tuple[DataFrame, DataFrame]:
    """(nodes, found): nodes has one row per different (label, vector): label, h1, h2 (a 128-bit hash of the vector), embedding, node (smallest vec_id), copies.
    found has per node and block its links into the block and an edge of the block's spanning forest: node, n, root (or null).

    Codebooks are fitted on at most `sample` vectors, with as many centres as give a label that a vector is likely to have cells of about `cell_size`; every vector is indexed.
    Each one goes to its home cell and, nearest first, to the other cells within reach that sort after it; a cell too large for one task is compared block by block.
    """
    spark = vectors.sparkSession
    nodes = cut(
        hashed(valid_vectors(vectors)).groupBy("label", "h1", "h2").agg(F.min("vec_id").alias("node"), F.count("*").alias("copies"), F.first("embedding").alias("embedding"))
    )
    likely = nodes.groupBy("label").agg(F.count("*").alias("n")).agg(F.sum(F.col("n") * F.col("n")) / F.sum("n")).head()[0] or 1
    some = [np.array(r[0], dtype=float) for r in nodes.orderBy(F.xxhash64("node")).limit(sample).select("embedding").collect()]
    books: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    k = max(1, min(round((float(likely) / cell_size) ** 0.5), len(some)))
    for dim in sorted({len(x) for x in some}):
        x = np.stack([v / np.abs(v).max() for v in some if len(v) == dim])
        x /= np.linalg.norm(x, axis=1, keepdims=True)
        half = dim // 2
        books[dim] = (codebook(x[:, :half], k) if half else np.zeros((1, 0)), codebook(x[:, half:], k))
    known = spark.sparkContext.broadcast(books)

    def unit(x: np.ndarray) -> np.ndarray:
        x = x / np.abs(x).max(axis=1, keepdims=True)
        return x / np.linalg.norm(x, axis=1, keepdims=True)

    def emit(batches):
        for b in batches:
            label, node, copies = (np.asarray(b.column(i).to_numpy(zero_copy_only=False)) for i in (0, 2, 3))
            vec = b.column(1).to_pylist()
            dims = np.array([len(v) for v in vec])
            for dim in np.unique(dims):
                rows = np.flatnonzero(dims == dim)
                raw = np.array([vec[r] for r in rows], dtype=np.float64)
                kept = [v.tobytes() for v in raw]
                for s in range(0, len(rows), 1024):
                    r, x = rows[s : s + 1024], unit(raw[s : s + 1024])
                    if dim in known.value:
                        a, c = known.value[dim]
                        half = dim // 2
                        (i, hi), (j, hj) = bounds(x[:, :half], a), bounds(x[:, half:], c)
                        home = i * len(c) + j
                        limit = reach(cosine, int(dim), target_recall)
                        visits = [(w, i_ * len(c) + j_) for w in range(len(r)) for i_, j_ in nearest_cells(hi[w], hj[w], limit)] if len(a) * len(c) > 1 else []
                        q, cell = np.array(visits, dtype=np.int64).reshape(-1, 2).T
                        later = cell > home[q]
                        q, cell = q[later], cell[later]
                    else:  # a length that the sample lacks: one cell
                        home, q, cell = np.zeros(len(r), np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
                    who = np.concatenate([np.arange(len(r)), np.arange(len(r)), q])
                    key = [f"{label[r[w]]}:{dim}:{c}" for w, c in zip(who, np.concatenate([home, home, cell]))]
                    role = np.concatenate([np.zeros(len(r)), np.ones(len(r)), np.ones(len(q))]).astype(np.int32)
                    # node and copies of a home cell's own probes count both ways: `same` marks them
                    same = np.concatenate([np.ones(2 * len(r)), np.zeros(len(q))]).astype(bool)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(key), pa.array(role), pa.array(node[r[who]]), pa.array(copies[r[who]]), pa.array(same), pa.array([kept[s + w] for w in who], pa.binary())],
                        ["key", "role", "node", "copies", "same", "vec"],
                    )

    rows = nodes.select("label", "embedding", "node", "copies").mapInArrow(emit, "key string, role int, node long, copies long, same boolean, vec binary")

    def compare(pdf):
        import pandas as pd

        x, y = pdf[pdf.role == 0], pdf[pdf.role == 1]
        if not len(x) or not len(y):
            return pd.DataFrame({"node": [], "n": [], "root": []}).astype({"node": "int64", "n": "int64", "root": "Int64"})
        u, v = (unit(np.frombuffer(b"".join(z.vec), dtype=np.float64).reshape(len(z), -1)) for z in (x, y))
        a, b = np.nonzero(u @ v.T >= cosine)
        xn, yn, same = x.node.to_numpy(), y.node.to_numpy(), y.same.to_numpy()
        keep = xn[a] != yn[b]
        a, b = a[keep], b[keep]
        n_x = np.bincount(a, weights=y.copies.to_numpy()[b], minlength=len(x)).astype(np.int64)
        once = ~same[b]  # a home cell meets itself both ways; other cells only once, so both ends are counted
        n_y = np.bincount(b[once], weights=x.copies.to_numpy()[a[once]], minlength=len(y)).astype(np.int64)
        p, q = forest(a, b, xn, yn)
        out = pd.concat([pd.DataFrame({"node": xn, "n": n_x}), pd.DataFrame({"node": yn, "n": n_y})])
        out = out[out.n > 0].groupby("node", as_index=False).n.sum()
        return pd.DataFrame({"node": [*out.node, *p], "n": [*out.n, *([0] * len(p))], "root": pd.array([None] * len(out) + list(q), dtype="Int64")})

    found = blocked(rows, block).groupBy("key", "bi", "bp").applyInPandas(compare, "node long, n long, root long")
    return nodes, cut(found)


def near_duplicates(vectors: DataFrame, **search) -> DataFrame:
    """vec_id, n_links, component_id, kept for every row. Vectors that can't link have no links and their own id."""
    nodes, found = links(vectors, **search)
    comp = components(found.where("root is not null").select(F.col("node").alias("a"), F.col("root").alias("b")))
    n = found.groupBy("node").agg(F.sum("n").alias("n"))
    per_node = nodes.drop("embedding").join(n, "node", "left").join(comp, "node", "left").select(
        "label", "h1", "h2", (F.coalesce("n", F.lit(0)) + F.col("copies") - 1).alias("n"), F.coalesce("component", "node").alias("c")
    )
    good = hashed(valid_vectors(vectors)).select("vec_id", "label", "h1", "h2").join(per_node, ["label", "h1", "h2"], "left").select("vec_id", "n", "c")
    bad = vectors.where(~can_link()).select("vec_id", F.lit(0).cast("long").alias("n"), F.col("vec_id").alias("c"))
    out = good.unionByName(bad)
    return out.select("vec_id", F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), F.coalesce("c", "vec_id").cast("long").alias("component_id")).withColumn("kept", F.col("vec_id") == F.col("component_id"))


def op4_embedding_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


QUERIES = {"op4_embedding_links": op4_embedding_links}
SQL = {
    "op4_embedding_links": """
WITH RECURSIVE unit AS (
  SELECT vec_id, label, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
link AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM unit a JOIN unit b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.v) = len(b.v)
  WHERE list_dot_product(a.v, b.v) / sqrt(list_dot_product(a.v, a.v) * list_dot_product(b.v, b.v)) >= 0.93),
walk AS (
  SELECT vec_id AS node, vec_id AS seen FROM embeddings
  UNION
  SELECT w.node, l.b FROM walk w JOIN link l ON l.a = w.seen),
comp AS (SELECT node, min(seen) AS component_id FROM walk GROUP BY node),
n AS (SELECT a, count(*) AS n FROM link GROUP BY a)
SELECT e.vec_id, coalesce(n.n, 0)::BIGINT AS n_links, c.component_id::BIGINT AS component_id, e.vec_id = c.component_id AS kept
FROM embeddings e LEFT JOIN n ON n.a = e.vec_id LEFT JOIN comp c ON c.node = e.vec_id
"""
}
