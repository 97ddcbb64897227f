"""Benchmark decontamination: greedy string tiling over shared-token seeds, and the share of a test item that the tiles cover."""

from __future__ import annotations

import heapq
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

TOKEN = re.compile(r"[^\W_]+")
BASE = np.uint64(0x9E3779B97F4A7C15)
INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))


def tokens(text: str | None) -> list[str]:
    """Runs of letters and digits, lower-cased."""
    return TOKEN.findall((text or "").lower())


def window_hashes(ids: np.ndarray, size: int) -> np.ndarray:
    """Karp-Rabin hash of every window of `size` ids, modulo 2^64, each from the one before; the time doesn't depend on the size."""
    n = len(ids) - size + 1
    if n < 1:
        return np.zeros(0, dtype=np.uint64)
    with np.errstate(over="ignore"):
        mixed = (ids.astype(np.uint64) + np.uint64(1)) * np.uint64(0xBF58476D1CE4E5B9)
        mixed ^= mixed >> np.uint64(29)
        sums = np.r_[np.uint64(0), np.cumsum(mixed * np.cumprod(np.full(len(ids), INVERSE)))]
        return (sums[size:] - sums[:n]) * np.cumprod(np.full(n, BASE))


def run_length(x: np.ndarray, y: np.ndarray, step: int = 64) -> int:
    """How many leading entries are equal."""
    n, at = min(len(x), len(y)), 0
    while at < n:
        same = x[at : min(n, at + step)] == y[at : min(n, at + step)]
        if not same.all():
            return at + int(np.argmin(same))
        at, step = at + step, step * 2
    return n


def tile(doc: np.ndarray, item: np.ndarray, least: int, most_pairs: int = 1 << 20) -> list[tuple[int, int, int]]:
    """Greedy string tiling: (start in doc, start in item, length) of non-overlapping shared runs, longest first, none under `least`.

    Window hashes of a falling size give the seeds; only those that start a run grow, as far as both sides agree and are free. A run that a tile has cut into meanwhile
    goes back among the others with its free parts, so that no shared run of the size is left when the size falls. Equal lengths: first in
    the document, then first in the item. An id below zero matches nothing. Seeds are looked at `most_pairs` at a time, whatever repeats."""
    d, i = doc.copy(), item.copy()  # what a tile holds becomes -1 on one side, -2 on the other
    d[d < 0] = -1
    i[i < 0] = -2
    tiles, size = [], max(least, len(item))
    while (i >= 0).any():
        hashes, mine = window_hashes(d, size), window_hashes(i, size)
        order = np.argsort(mine, kind="stable")
        lo, hi = np.searchsorted(mine[order], hashes, "left"), np.searchsorted(mine[order], hashes, "right")
        hit = np.flatnonzero(hi > lo)
        ends, found, a = np.cumsum(hi[hit] - lo[hit]), [], 0
        while a < len(hit):
            b = max(a + 1, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + most_pairs, side="right")))
            n = (hi - lo)[hit[a:b]]
            s = np.repeat(hit[a:b], n)
            p = order[np.repeat(lo[hit[a:b]], n) + np.arange(len(s)) - np.repeat(np.cumsum(n) - n, n)]
            fresh = (s == 0) | (p == 0) | (d[s - 1] != i[p - 1])  # others are part of the run that starts before
            for u, v in zip(s[fresh].tolist(), p[fresh].tolist()):
                n = run_length(d[u:], i[v:])
                if n >= size:
                    found.append((-n, u, v))
            a = b
        heapq.heapify(found)
        while found:
            n, s, p = heapq.heappop(found)
            free = d[s : s - n] == i[p : p - n]
            if free.all():
                d[s : s - n], i[p : p - n] = -1, -2
                tiles.append((s, p, -n))
            else:
                spans = np.flatnonzero(np.diff(np.r_[False, free, False])).reshape(-1, 2)
                for lo_, hi_ in spans[spans[:, 1] - spans[:, 0] >= size].tolist():
                    heapq.heappush(found, (lo_ - hi_, s + lo_, p + lo_))
        if size == least:
            break
        size = max(least, size // 2)
    return tiles


class Index:
    """A block of test items: word numbers, token arrays and sorted hashes of their windows."""

    def __init__(self, items: list[tuple[int, str]], least: int):
        self.least = least
        self.words: dict[str, int] = {}
        self.items = []
        hashes, owner = [], []
        for k, (item, text) in enumerate(items):
            ids = np.array([self.words.setdefault(w, len(self.words)) for w in tokens(text)], dtype=np.int64)
            self.items.append((item, ids))
            h = window_hashes(ids, min(least, max(len(ids), 1)))
            if len(ids) < least:
                h = h[:0]
            hashes.append(h), owner.append(np.full(len(h), k))
        hashes, owner = np.concatenate(hashes), np.concatenate(owner)
        order = np.argsort(hashes, kind="stable")
        self.hashes, self.owner = hashes[order], owner[order]
        self.sieve = np.zeros(1 << 20, dtype=bool)
        self.sieve[(self.hashes >> np.uint64(44)).astype(np.int64)] = True


def item_blocks(benchmark: DataFrame, most_bytes: int):
    """Items in blocks whose texts hold at most `most_bytes` each, so what is sent to the executors has that size at most."""
    block, size = [], 0
    for r in benchmark.select(F.col("item_id").cast("long"), "text").where("text is not null").orderBy("item_id", "text").toLocalIterator():
        n = len(r[1].encode())
        if block and size + n > most_bytes:
            yield block
            block, size = [], 0
        block.append((r[0], r[1]))
        size += n
    if block:
        yield block


def overlaps(docs: DataFrame, benchmark: DataFrame, least: int = 5, coverage: float = 0.5, most_bytes: int = 16 << 20) -> DataFrame:
    """doc_id, item_id, coverage, n_tiles, longest, contaminated of each pair of document and test item that share at least `coverage`
    of the item's tokens in tiles of `least` tokens or more.

    Whole texts; null and empty texts have no tokens; items shorter than `least` tokens match nothing; an empty table gives no rows; rows and items that repeat
    are compared each for itself; null ids stay null; other columns aren't read. Documents are read once for every block of items."""
    spark = docs.sparkSession
    kind = "doc_id long, item_id long, coverage double, n_tiles int, longest int, contaminated boolean"
    out = None
    for block in item_blocks(benchmark, most_bytes):
        known = spark.sparkContext.broadcast(Index(block, least))

        def run(batches, known=known):
            ix = known.value
            get = ix.words.get
            for b in batches:
                rows = []
                for doc, text in zip(b.column(0).to_pylist(), b.column(1)):
                    ids = np.array([get(w, -1) for w in tokens(text.as_py())], dtype=np.int64)
                    h = window_hashes(ids, least)
                    h, often = np.unique(h[ix.sieve[(h >> np.uint64(44)).astype(np.int64)]], return_counts=True)
                    lo, hi = np.searchsorted(ix.hashes, h, "left"), np.searchsorted(ix.hashes, h, "right")
                    seeds: dict[int, int] = {}
                    for x, y, n in zip(lo[hi > lo].tolist(), hi[hi > lo].tolist(), often[hi > lo].tolist()):
                        for k in np.unique(ix.owner[x:y]).tolist():
                            seeds[k] = seeds.get(k, 0) + n
                    for k, n in seeds.items():
                        item, other = ix.items[k]
                        if (n + 1) * least < coverage * len(other):  # n seeds cover at most n * least tokens
                            continue
                        tiles = tile(ids, other, least)
                        share = sum(t[2] for t in tiles) / len(other)
                        if share >= coverage:
                            rows.append((doc, item, share, len(tiles), max(t[2] for t in tiles), True))
                cols = list(zip(*rows)) or [[]] * 6
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.float64(), pa.int32(), pa.int32(), pa.bool_()))], ["doc_id", "item_id", "coverage", "n_tiles", "longest", "contaminated"])

        part = docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, kind)
        out = part if out is None else out.unionByName(part)
    return spark.createDataFrame([], kind) if out is None else out


def op8_benchmark_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    return overlaps(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


QUERIES = {"op8_benchmark_overlap": op8_benchmark_overlap}
SQL: dict[str, str] = {}
