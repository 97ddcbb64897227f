"""SimHash near-duplicates: generalised pigeonhole search with a threshold of its own for each part of the fingerprint."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import blocked, components, cut, forest, perhaps_in, table

U64 = np.uint64
ROW_PRICE = 64  # a row that is dealt out costs about as much as so many comparisons


def _bits(hashes: np.ndarray) -> np.ndarray:
    """How many of the hashes have each of the 64 bits set."""
    total = np.zeros(64, dtype=np.int64)
    for i in range(0, len(hashes), 1 << 15):  # bounded memory for very long texts
        total += np.unpackbits(hashes[i : i + (1 << 15)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return total


def fingerprint(words: list[bytes], shingle: int, seeds: tuple[int, ...] = (42,), repeats: bool = True) -> list[int]:
    """One unsigned 64-bit fingerprint per seed of the words' shingles, with or without repeats; no words: zero.

    A bit is set if it is set in over half of the shingles' XXH64 hashes. Fewer words than a shingle: the whole sequence is one."""
    if not words:
        return [0] * len(seeds)
    if len(words) <= shingle:
        grams = [b" ".join(words)]
    else:
        grams = list(map(b" ".join, zip(*(words[i:] for i in range(shingle)))))
    if not repeats:
        grams = list(set(grams))
    out = []
    for seed in seeds:
        digest = xxhash.xxh64_intdigest
        h = np.array([digest(g, seed) for g in grams], dtype="<u8")
        out.append(int(np.packbits(_bits(h) * 2 > len(h), bitorder="little").view("<u8")[0]))
    return out


def words_of(text: str | None) -> list[bytes]:
    """A-Z lower-cased, split at ASCII white space."""
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def fingerprints(docs: DataFrame, shingle: int = 3, seeds: tuple[int, ...] = (42,)) -> DataFrame:
    """doc_id, fp (array of longs, one per seed) of every whole text; null texts are empty and get zero."""

    def run(batches):
        for b in batches:
            got = [[x - (1 << 64) if x >> 63 else x for x in fingerprint(words_of(t.as_py()), shingle, seeds)] for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(got, pa.list_(pa.int64()))], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, fp array<long>")


def group_bits(sample: np.ndarray, parts: int) -> np.ndarray:
    """An order of the 64 bits in which those that go together in the sample stand in the same part."""
    n = 64
    if len(sample) > 2:
        x = np.unpackbits(sample.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(float)
        x -= x.mean(0)
        sd = np.sqrt((x * x).mean(0))
        c = np.abs((x.T @ x) / len(x) / np.maximum(np.outer(sd, sd), 1e-9))
        np.fill_diagonal(c, 0)
    else:
        c = np.zeros((n, n))
    left, order = set(range(n)), []
    for k in range(parts):
        size = n // parts + (k < n % parts)
        own = [max(sorted(left), key=lambda b: c[b, sorted(left)].sum())]
        left.discard(own[0])
        while len(own) < size:
            own.append(max(sorted(left), key=lambda b: c[b, own].sum()))
            left.discard(own[-1])
        order += own
    return np.array(order)


def widths(parts: int) -> list[int]:
    """Bits of each part."""
    return [64 // parts + (k < 64 % parts) for k in range(parts)]


def split_parts(fp: np.ndarray, order: np.ndarray, parts: int) -> np.ndarray:
    """Values of the fingerprint's parts (n, parts)."""
    bits = np.unpackbits(fp.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")[:, order].astype(np.int64)
    ends = np.cumsum([0, *widths(parts)])
    return np.stack([bits[:, a:b] @ (1 << np.arange(b - a)) for a, b in zip(ends, ends[1:])], axis=1).reshape(len(fp), parts)


def balls(width: int, most: int) -> list[np.ndarray]:
    """Masks of `width` bits at exactly 0, 1, 2 ... bits from zero."""
    one = [1 << b for b in range(width)]
    out = [np.array([0]), np.array(one)]
    if most > 1:
        out.append(np.array([a | b for i, a in enumerate(one) for b in one[:i]]))
    return out[: most + 1]


def choose_parts(n: int, within: int, choices: tuple[int, ...] = (4, 5, 6)) -> int:
    """How many parts to search by, from the rows dealt out and the comparisons to expect of n fingerprints spread evenly.

    Every choice finds the same pairs: few wide parts compare less and probe more."""

    def cost(parts):
        ones, width = max(0, within - parts + 1), 64 / parts
        probes = parts + ones * width  # thresholds of 0, `ones` of them raised to 1
        return (parts + ones * width) * ROW_PRICE + probes * n / 2**width

    return min((p for p in choices if within - p + 1 <= p), key=cost, default=choices[0])


def expected(hist: list[np.ndarray], most: int) -> list[np.ndarray]:
    """For each part (most + 2, values): index rows within threshold -1 (none), 0, 1 ... of each value."""
    out = []
    for h in hist:
        v, width = np.arange(len(h)), len(h).bit_length() - 1
        c = np.zeros((most + 2, len(h)), dtype=np.int64)
        for t, masks in enumerate(balls(width, most)):
            c[t + 1] = c[t] + sum(h[v ^ m] for m in masks)
        out.append(c)
    return out


def allocate(values: np.ndarray, cost: list[np.ndarray], total: int, most: int, row: float = ROW_PRICE) -> np.ndarray:
    """Per fingerprint the thresholds (-1 .. most) of its parts with the given sum and the least expected work, by dynamic programming.

    Work: the index rows to compare with, and `row` for every probe besides that of the own value, which its index row carries along."""
    n, parts = values.shape
    best, choice = {0: np.zeros(n)}, []
    for i in range(parts):
        width = cost[i].shape[1].bit_length() - 1
        price = np.array([0, *np.cumsum([len(b) for b in balls(width, most)]) - 1]) * row
        c = cost[i][:, values[:, i]] + price[:, None]
        new, took = {}, {}
        for s, so_far in best.items():
            for t in range(-1, most + 1):
                x = so_far + c[t + 1]
                if s + t not in new:
                    new[s + t], took[s + t] = x, np.full(n, t)
                else:
                    less = x < new[s + t]
                    new[s + t] = np.where(less, x, new[s + t])
                    took[s + t] = np.where(less, t, took[s + t])
        best = new
        choice.append(took)
    out, at = np.zeros((n, parts), dtype=np.int64), np.full(n, total)
    for i in range(parts - 1, -1, -1):
        for s, t in choice[i].items():
            here = at == s
            out[here, i] = t[here]
        at = at - out[:, i]
    return out


INDEX, BOTH, PROBE = 0, 1, 2  # what a row does at its key; sorted, index rows come first


def sorted_groups(batches, n_key: int, columns: int):
    """Batches of rows sorted by their first n_key columns, as whole groups: matrices (columns, rows) of longs that cut no group in two."""

    def matrices():
        for x in batches:
            yield np.stack([np.asarray(x.column(i).to_numpy(zero_copy_only=False)).astype(np.int64) for i in range(columns)])
        yield None

    rest = None
    for x in matrices():
        if x is not None:
            x = x if rest is None else np.concatenate([rest, x], axis=1)
            new = np.flatnonzero((x[:n_key, 1:] != x[:n_key, :-1]).any(0))
            at = int(new[-1]) + 1 if len(new) else 0
            x, rest = x[:, :at], x[:, at:]
        else:
            x = rest
        if x is not None and x.shape[1]:
            yield x


def linked(batches, limits: tuple[tuple[int, int], ...], most_pairs: int = 1 << 21):
    """Edges (a, b) from rows sorted by group (key, bi, bp) and role: within a group every probe meets every index row.

    limits: (number of fingerprint columns, bits that may differ in them together), for columns in their order; a pair is a link if all hold.
    Pairs are compared in slices of at most about `most_pairs` and only a spanning forest of the links is kept, so neither memory nor
    output grows with the square of a group."""

    def compare(x):
        start = np.flatnonzero(np.r_[True, (x[:3, 1:] != x[:3, :-1]).any(0)])
        group = np.repeat(np.arange(len(start)), np.diff(np.r_[start, x.shape[1]]))
        n_index = np.bincount(group, weights=x[3] <= BOTH, minlength=len(start)).astype(np.int64)
        probes = np.flatnonzero((x[3] >= BOTH) & (n_index[group] > 0))
        per = n_index[group[probes]]
        ends = np.cumsum(per)
        lo = 0
        while lo < len(probes):
            hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + most_pairs, side="right")))
            p, n = probes[lo:hi], per[lo:hi]
            b = np.repeat(p, n)
            a = np.repeat(start[group[p]], n) + np.arange(len(b)) - np.repeat(np.cumsum(n) - n, n)
            at = 5
            for width, bits in limits:
                off = sum(np.bitwise_count((x[at + k, a] ^ x[at + k, b]).view(U64)).astype(np.int16) for k in range(width))
                near = (off <= bits) & (x[4, a] != x[4, b])
                a, b, at = a[near], b[near], at + width
            if len(a):
                yield forest(a, b, x[4], x[4])
            lo = hi

    edges, held = [], 0

    def settle():
        if not edges:
            return []
        a, b = (np.concatenate(e) for e in zip(*edges))
        return [forest(np.arange(len(a)), np.arange(len(b)), a, b)]

    for x in sorted_groups(batches, 3, 5 + sum(w for w, _ in limits)):
        for e in compare(x):
            edges.append(e)
            held += len(e[0])
        if held > 1 << 20:
            edges = settle()
            held = len(edges[0][0])
    for a, b in settle():
        yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])


def near_links(nodes: DataFrame, within: int, parts: int | None = 4, most: int = 1, verify: int | None = None, block: int = 512, wide: int = 4096, sample: int = 4096) -> DataFrame:
    """Edges (a, b) that connect all nodes whose first fingerprints differ in at most `within` bits and, with `verify`, whose other
    fingerprints differ in at most so many bits together.

    nodes: node, fp (array of longs; fp[0] is searched by); one row per distinct fp. Every pair within reach is compared: thresholds of a fingerprint's parts add up
    to within - parts + 1, so at least one part of any such pair is found by its probe. parts None: as many as cost least. A value with over `block` index rows
    is refined by a second part where the other parts' budget allows it, and what is still larger is compared in blocks of `wide` x `wide`, each of which
    emits a forest of at most twice that many edges.
    On the driver: a sample of at most `sample` fingerprints and parts x 65,536 counts.
    """
    spark = nodes.sparkSession
    parts = choose_parts(nodes.count(), within) if parts is None else parts
    refine = within < parts - 1
    first = nodes.select("fp").head(1)
    width = len(first[0][0]) if first and verify is not None else 1
    some = np.array([r[0] for r in nodes.select(F.col("fp")[0], "node").orderBy(F.xxhash64("node")).limit(sample).collect()], dtype=np.int64).view(U64)
    order = group_bits(some, parts)

    def count(batches):
        for b in batches:
            fp = np.array([x[0] for x in b.column(0).to_pylist()], dtype=np.int64).view(U64)
            key, n = np.unique(split_parts(fp, order, parts) + (np.arange(parts) << 16), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(key.astype(np.int64)), pa.array(n.astype(np.int64))], ["key", "n"])

    hist = [np.zeros(1 << w, dtype=np.int64) for w in widths(parts)]
    for r in nodes.select("fp").mapInArrow(count, "key long, n long").groupBy("key").agg(F.sum("n").alias("n")).collect():  # at most parts x 65,536 rows
        hist[r["key"] >> 16][r["key"] & 0xFFFF] = r["n"]
    known = spark.sparkContext.broadcast((order, hist, expected(hist, most)))
    total = within - parts + 1
    sig = [f"s{k}" for k in range(width)]
    names = ["key", "role", "heavy", "node", *sig]

    def emit(batches):
        order, hist, cost = known.value
        for b in batches:
            node = np.asarray(b.column(0).to_numpy(zero_copy_only=False))
            fps = np.array(b.column(1).to_pylist(), dtype=np.int64).reshape(len(node), -1)
            v = split_parts(fps[:, 0].copy().view(U64), order, parts)
            t = allocate(v, cost, total, most)
            rows = []  # role, rows, keys, heavy

            def put(role, who, i, value):
                there = (role != PROBE) | (hist[i][value] > 0)  # probes of values that nothing has find nothing
                who, value = who[there], value[there]
                heavy = hist[i][value] > block
                key = value | (i << 16)
                rows.append((role, who[~heavy], key[~heavy], False))
                who, key = who[heavy], key[heavy]
                for j in [j for j in range(parts) if j != i] if refine else [None]:
                    k = key if j is None else key | ((j + 1) << 20) | (v[who, j] << 24)
                    rows.extend((r, who, k, True) for r in ((INDEX, PROBE) if role == BOTH else (role,)))  # blocks tell the two apart

            for i in range(parts):
                own = t[:, i] >= 0
                put(INDEX, np.flatnonzero(~own), i, v[~own, i])
                put(BOTH, np.flatnonzero(own), i, v[own, i])
                for d, m in enumerate(balls(widths(parts)[i], most)):
                    if d:
                        who = np.flatnonzero(t[:, i] >= d)
                        put(PROBE, np.repeat(who, len(m)), i, (v[who, i][:, None] ^ m).ravel())
            rows = [r for r in rows if len(r[1])]
            if not rows:
                continue
            who = np.concatenate([r[1] for r in rows])
            size = [len(r[1]) for r in rows]
            full = [pa.array(np.concatenate([r[2] for r in rows])), pa.array(np.repeat([r[0] for r in rows], size).astype(np.int32)), pa.array(np.repeat([r[3] for r in rows], size)), pa.array(node[who])]
            full += [pa.array(fps[who, k]) for k in range(width)]
            for s in range(0, len(who), 1 << 16):
                yield pa.RecordBatch.from_arrays([x.slice(s, 1 << 16) for x in full], names)

    rows = nodes.select("node", "fp").mapInArrow(emit, "key long, role int, heavy boolean, node long, " + ", ".join(f"{s} long" for s in sig))
    none = {"bi": F.lit(0).cast("long"), "bp": F.lit(0).cast("long")}
    if any((h > block).any() for h in hist):
        rows = cut(rows)
        many = blocked(rows.where("heavy").withColumn("role", (F.col("role") == PROBE).cast("int")), wide).withColumn("role", F.when(F.col("role") == 1, PROBE).otherwise(INDEX))
        rows = rows.where("not heavy").withColumns(none).unionByName(many.select(*rows.columns, "bi", "bp"))
    else:
        rows = rows.withColumns(none)
    rows = rows.repartition("key", "bi", "bp").sortWithinPartitions("key", "bi", "bp", "role")
    limits = ((1, within),) if verify is None else ((1, within), (width - 1, verify))
    return rows.select("key", "bi", "bp", "role", "node", *sig).mapInArrow(lambda batches: linked(batches, limits), "a long, b long")


def classes(prints: DataFrame, confirm=None, orders: tuple[tuple[int, ...], ...] = (), **search) -> DataFrame:
    """doc_id, fp, component_id (smallest doc_id reachable over links of fingerprints) for prints of (doc_id, fp).

    `confirm` turns the classes (node, component) of the search into the links (a, b) that hold inside them. `orders` names the fingerprints of each search, the one to
    search by first (all in their order, once, by default). Copies share a fingerprint and are one node; null doc_ids are grouped by their fingerprint but never name a class
    unless all of it is null."""
    prints = cut(prints)
    nodes = cut(prints.groupBy("fp").agg(F.min("doc_id").alias("node")).where("node is not null"))
    views = [nodes.select("node", F.array(*(F.col("fp")[i] for i in o)).alias("fp")) for o in orders] or [nodes]
    comp = components(reduce(DataFrame.unionByName, (near_links(v, **search) for v in views)))
    if confirm:
        comp = components(confirm(comp))
    by_fp = nodes.join(comp, "node", "left").select("fp", F.coalesce("component", "node").alias("component_id"))
    return prints.join(by_fp, "fp", "left").select("doc_id", "fp", F.col("component_id"))


# ---- near-duplicate texts ----


def grams_of(words: list[bytes], shingle: int) -> list[bytes]:
    """Distinct shingles; fewer words than a shingle: the whole sequence; none: none."""
    if len(words) <= shingle:
        return [b" ".join(words)] if words else []
    return list(set(map(b" ".join, zip(*(words[i:] for i in range(shingle))))))


def wide_print(grams: list[bytes]) -> list[int]:
    """Two signed longs: the 128 bits that are set in over half of the grams' XXH3 hashes."""
    total = np.zeros(128, dtype=np.int64)
    for i in range(0, len(grams), 1 << 15):  # bounded memory for very long texts
        raw = np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, grams[i : i + (1 << 15)])), dtype=np.uint8)
        total += np.unpackbits(raw.reshape(-1, 16), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return np.packbits(total * 2 > len(grams), bitorder="little").view("<i8").tolist()


def search_prints(docs: DataFrame, shingle: int = 5) -> DataFrame:
    """doc_id, fp of four: two of the distinct words to search by (an edit touches few of them), two of shingles of `shingle` words."""

    def run(batches):
        for b in batches:
            got = []
            for t in b.column(1):
                words = words_of(t.as_py())
                got.append([*wide_print(list(set(words))), *wide_print(grams_of(words, shingle))])
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(got, pa.list_(pa.int64()))], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, fp array<long>")


def alike(node: np.ndarray, side: np.ndarray | None, sets: list[np.ndarray], least: float) -> tuple[np.ndarray, np.ndarray]:
    """Edges (a, b) that connect the rows whose sorted sets have at least `least` of their union in common, counted exactly.

    side: compare only rows of different sides. Rows that are connected already are not compared again, so a group of
    equals costs little; the overlaps of one row with all others are counted together, over the rows that hold its elements."""
    m, size = len(node), np.array([len(s) for s in sets])
    flat = np.concatenate(sets) if m else np.zeros(0, np.int64)
    _, token = np.unique(flat, return_inverse=True)
    ends = np.cumsum(np.r_[0, size])
    order = np.argsort(token, kind="stable")
    holder, first = np.repeat(np.arange(m), size)[order], np.r_[0, np.cumsum(np.bincount(token))] if len(token) else np.zeros(1, np.int64)
    root, edges = np.arange(m), []
    for i in range(m):
        other = (root != root[i]) & (np.arange(m) < i) & (np.minimum(size, size[i]) >= least * np.maximum(size, size[i])) & (size > 0)
        if side is not None:
            other &= side != side[i]
        if not other.any():
            continue
        both = np.zeros(m, dtype=np.int64)
        lo, n = first[token[ends[i] : ends[i + 1]]], np.diff(first)[token[ends[i] : ends[i + 1]]]
        step = np.cumsum(n)
        a = 0
        while a < len(n):  # bounded memory: the holders of some tokens at a time
            b = max(a + 1, int(np.searchsorted(step, (step[a - 1] if a else 0) + (1 << 20), side="right")))
            spot = np.repeat(lo[a:b], n[a:b]) + np.arange(n[a:b].sum()) - np.repeat(np.cumsum(n[a:b]) - n[a:b], n[a:b])
            both += np.bincount(holder[spot], minlength=m)
            a = b
        for j in np.flatnonzero(other & (both >= least * (size + size[i] - both) - 1e-9)).tolist():
            if root[j] != root[i]:
                edges.append((node[i], node[j]))
                root[root == max(root[i], root[j])] = min(root[i], root[j])
    return np.array([e[0] for e in edges], dtype=np.int64), np.array([e[1] for e in edges], dtype=np.int64)


def confirmed(docs: DataFrame, classes_: DataFrame, shingle: int = 5, least: float = 0.8, most: int = 1 << 19) -> DataFrame:
    """Edges (a, b) that connect those nodes of each class (node, component) whose texts' sets of shingles have `least` of their union in common.

    What it returns depends on the classes and texts alone: every pair of a class is compared, or connected already. Only the shingles'
    hashes are moved, of texts in a class of two or more; a class of over `most` hashes goes to tasks in pairs of blocks. Where an id has several texts, one that fits is enough."""
    members = cut(classes_)
    some, _ = perhaps_in(docs.select(F.col("doc_id").cast("long").alias("node"), "text"), "node", members.select(F.col("node").alias("id")))

    def hashed(batches):
        for b in batches:
            got = [np.unique(np.array([xxhash.xxh3_64_intdigest(g) for g in grams_of(words_of(t.as_py()), shingle)], dtype=np.uint64).view(np.int64)) for t in b.column(1)]
            ends = np.cumsum([0, *map(len, got)]).astype(np.int32)
            flat = pa.array(np.concatenate(got) if got else np.zeros(0, np.int64))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.ListArray.from_arrays(pa.array(ends), flat)], ["node", "grams"])

    rows = cut(some.mapInArrow(hashed, "node long, grams array<long>").join(members, "node"))
    blocks = rows.groupBy("component").agg(F.ceil(F.sum(F.size("grams")) / most).alias("n")).where("n > 1")
    x = rows.join(blocks, "component", "left").withColumn("mine", F.when(F.col("n").isNull(), 0).otherwise(F.pmod(F.xxhash64("node", "grams"), F.col("n"))))
    x = x.withColumn("other", F.explode(F.when(F.col("n").isNull(), F.array(F.lit(0).cast("long"))).otherwise(F.sequence(F.lit(0).cast("long"), F.col("n").cast("long") - 1))))
    x = x.select("component", F.least("mine", "other").alias("bi"), F.greatest("mine", "other").alias("bp"), "node", F.col("mine").alias("side"), "grams")
    x = x.repartition("component", "bi", "bp").sortWithinPartitions("component", "bi", "bp")

    def run(batches):
        def one(key, group):
            node = np.array([g[0] for g in group], dtype=np.int64)
            side = None if key[1] == key[2] else np.array([g[1] for g in group], dtype=np.int64)
            a, b = alike(node, side, [g[2] for g in group], least)
            return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

        key, group = None, []
        for batch in batches:
            cols = [batch.column(i).to_pylist() for i in range(5)]
            lists = batch.column(5)
            for i, (*k, node, side) in enumerate(zip(*cols)):
                if k != key:
                    if len(group) > 1:
                        yield one(key, group)
                    key, group = k, []
                group.append((node, side, np.asarray(lists[i].values)))
        if len(group) > 1:
            yield one(key, group)

    return x.mapInArrow(run, "a long, b long").where("a <> b")


def first_of_each(docs: DataFrame, within: int = 5, verify: int = 34, shingle: int = 5, least: float = 0.8, **search) -> DataFrame:
    """Rows of docs whose doc_id is the smallest of their class of near-duplicates; one of rows that repeat an id.

    Candidates: one of two 64-bit fingerprints of the distinct words within `within` bits, and at most `verify` of 128 bits of
    `shingle`-word shingles differ. Links: all pairs of texts in one class of candidates whose sets of shingles have an exact similarity of `least`
    or more. Rows without an id stay unless their class has one with an id. Null texts are empty; empty texts are copies of each other."""
    prints = search_prints(docs, shingle)
    found = cut(classes(prints, lambda comp: confirmed(docs, comp, shingle, least), orders=((0, 2, 3), (1, 2, 3)), within=within, verify=verify, **({"parts": None} | search)))
    ids = found.where("doc_id is not null").groupBy("doc_id").agg(F.count("*").alias("n"), F.max(F.col("doc_id") == F.col("component_id")).alias("first"))
    ids = cut(ids.where("n > 1 or not first"))  # all others stay as they are
    some, untouched = perhaps_in(docs, "doc_id", ids.select(F.col("doc_id").alias("id")))
    twice = some.join(ids.where("first").select("doc_id"), "doc_id", "left_semi").dropDuplicates(["doc_id"])
    once = untouched.unionByName(some.join(ids.select("doc_id"), "doc_id", "left_anti").select(*docs.columns)).unionByName(twice.select(*docs.columns))
    if found.where("doc_id is null").limit(1).count():
        with_id = found.where("component_id is not null").select("fp").distinct()
        nameless = docs.where("doc_id is null")
        texts = search_prints(nameless.select(F.xxhash64("text").alias("doc_id"), "text"), shingle).join(with_id, "fp", "left_anti").select(F.col("doc_id").alias("_h")).distinct()
        once = once.unionByName(nameless.withColumn("_h", F.xxhash64("text")).join(texts, "_h", "left_semi").drop("_h"))
    return once.select(*docs.columns)


def op5_simhash_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = classes(fingerprints(table(spark, sf_dir, "documents"), shingle=3), within=2)
    return out.select("doc_id", F.lower(F.lpad(F.hex(F.col("fp")[0]), 16, "0")).alias("fingerprint"), "component_id")


QUERIES = {"op5_simhash_classes": op5_simhash_classes}
SQL: dict[str, str] = {}
