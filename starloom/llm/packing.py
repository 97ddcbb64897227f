"""Sequence packing: repeat counts of filling combinations by non-negative least squares, then a greedy rest."""

from __future__ import annotations

import zlib
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, table

WINDOW = 2048
END_ID = 1
_ENCODERS: dict = {}


def _encoder(name: str):
    """Ids of byte_bpe_50k.json. Its rank file gives the same ids several times faster; texts with the special
    token's string go to the tokenizer itself, which reads that string as one id."""
    if name not in _ENCODERS:
        import base64

        from starloom import _tokenizer_assets as P
        import tiktoken
        from tokenizers import Tokenizer

        slow = Tokenizer.from_file(P.path(f"{name}.json"))
        with open(P.path(f"{name}.tiktoken"), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        fast = tiktoken.Encoding(name, pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
        special = [t.content for t in slow.get_added_tokens_decoder().values()]
        _ENCODERS[name] = (fast, slow, special)
    return _ENCODERS[name]


def token_ids(text: str, name: str = "byte_bpe_50k") -> list[int]:
    fast, slow, special = _encoder(name)
    if any(s in text for s in special):
        return slow.encode(text, add_special_tokens=False).ids
    return fast.encode_ordinary(text)


def pieces(docs: DataFrame, window: int = WINDOW, vocabulary: str = "byte_bpe_50k") -> DataFrame:
    """Pieces of at most `window` ids of every document, whole text, null as empty: doc_id, start, length, ids_crc32, doc_tokens."""

    def run(batches):
        for batch in batches:
            doc, start, length, crc, total = [], [], [], [], []
            for i, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                ids = np.array([*token_ids(text.as_py() or "", vocabulary), END_ID], dtype="<u4")
                for s in range(0, len(ids), window):
                    part = ids[s : s + window]
                    doc.append(i), start.append(s), length.append(len(part)), crc.append(zlib.crc32(part.tobytes())), total.append(len(ids))
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (doc, start, length, crc, total)], ["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, start long, length long, ids_crc32 long, doc_tokens long")


def combinations(hist: np.ndarray, window: int, partners: int = 12) -> list[tuple[int, ...]]:
    """Combinations of one to four lengths that fill the window exactly, from lengths that occur.

    All pairs; in triples and quadruples one or two lengths are among the `partners` that hold the most ids. What no combination takes goes to the greedy rest."""
    present = [int(x) for x in np.flatnonzero(hist)]
    common = sorted(sorted(present, key=lambda n: (-hist[n] * n, n))[:partners])
    out = {(window,)} if hist[window] else set()
    for a in present:
        rest = window - a
        if 0 < rest <= a and hist[rest]:
            out.add((a, rest))
        for b in common:
            if 0 < rest - b and hist[rest - b]:
                out.add(tuple(sorted((a, b, rest - b), reverse=True)))
            for c in common:
                if c <= b and 0 < rest - b - c and hist[rest - b - c]:
                    out.add(tuple(sorted((a, b, c, rest - b - c), reverse=True)))
    return sorted(out)


def solve_counts(hist: np.ndarray, combos: Sequence[tuple[int, ...]], sweeps: int = 12) -> np.ndarray:
    """Non-negative least squares of the histogram on the combinations' columns, by cyclic coordinate descent."""
    x = np.zeros(len(combos))
    left = hist.astype(float)
    cols = [tuple(sorted((n, c.count(n)) for n in set(c))) for c in combos]
    norm = [float(sum(m * m for _, m in c)) for c in cols]
    for _ in range(sweeps):
        for j, c in enumerate(cols):
            new = max(0.0, x[j] + sum(m * left[n] for n, m in c) / norm[j])
            step = new - x[j]
            if step:
                x[j] = new
                for n, m in c:
                    left[n] -= m * step
    return x


def plan_sequences(hist: np.ndarray, window: int = WINDOW) -> list[tuple[int, tuple[int, ...]]]:
    """(repeats, lengths) of every kind of sequence; together they use up the histogram exactly."""
    left = hist.astype(np.int64).copy()
    plan: list[tuple[int, tuple[int, ...]]] = []
    combos = combinations(hist, window)
    for n, combo in sorted(zip(solve_counts(hist, combos), combos), key=lambda p: (-p[0], p[1])):
        times = min([int(n + 1e-6), *(int(left[a]) // combo.count(a) for a in set(combo))])
        if times > 0:
            plan.append((times, combo))
            for a in combo:
                left[a] -= times
    lengths = [int(x) for x in np.flatnonzero(left)]
    while lengths:  # longest first, each time the longest that still fits, repeated as often as the counts allow
        room, used = window, {}
        k = len(lengths) - 1
        while k >= 0 and room > 0:
            a = lengths[k]
            m = min(room // a, int(left[a]))
            if m:
                used[a] = m
                room -= m * a
            k = int(np.searchsorted(lengths, min(room, a - 1), side="right")) - 1 if room else -1
        times = min(int(left[a]) // m for a, m in used.items())
        plan.append((times, tuple(a for a, m in used.items() for _ in range(m))))
        for a, m in used.items():
            left[a] -= times * m
        lengths = [a for a in lengths if left[a]]
    return plan


def segments(plan: list[tuple[int, tuple[int, ...]]]) -> np.ndarray:
    """Rows (length, first rank, first sequence, offset, pieces per sequence): where each length's pieces go by rank."""
    rank: dict[int, int] = {}
    out, sequence = [], 0
    for times, lengths in plan:
        offset = 0
        for a in dict.fromkeys(lengths):
            m = lengths.count(a)
            out.append((a, rank.get(a, 0), sequence, offset, m))
            rank[a] = rank.get(a, 0) + times * m
            offset += m * a
        sequence += times
    return np.array(sorted(out), dtype=np.int64).reshape(-1, 5)


def pack(cuts: DataFrame, window: int = WINDOW, salts: int = 64) -> DataFrame:
    """Adds sequence_id and offset to pieces (length and any other columns; doc_id and start order ties).

    The driver sees only the histogram of lengths (at most `window` rows). A piece's rank among those of its length is
    its rank within one of `salts` parts plus the sizes of the parts before, so that a length that a third of all
    pieces share is still ranked in many tasks. An empty table gives no sequences.
    """
    with_salt = cuts.withColumn("_salt", F.pmod(F.xxhash64("doc_id", "start"), F.lit(salts)))
    # at most window x salts rows, whatever the input
    n = {(r["length"], r["_salt"]): r["n"] for r in with_salt.groupBy("length", "_salt").agg(F.count("*").alias("n")).collect()}
    hist = np.zeros(window + 1, dtype=np.int64)
    before, rows = 0, []
    for (length, salt), k in sorted(n.items()):
        rows.append((length, salt, int(hist[length])))
        hist[length] += k
    first = {(a, s): b for a, s, b in rows}
    seg = segments(plan_sequences(hist, window))
    starts = seg[:, 0] * (1 << 40) + seg[:, 1] if len(seg) else np.zeros(0, np.int64)
    base = np.zeros((window + 1, salts), dtype=np.int64)
    for (a, s), b in first.items():
        base[a, s] = b
    names = cuts.columns
    known = cuts.sparkSession.sparkContext.broadcast((seg, starts, base))
    ranked = with_salt.withColumn("_rank", F.row_number().over(Window.partitionBy("length", "_salt").orderBy("doc_id", "start")).cast("long") - 1)

    def run(batches):
        seg, starts, base = known.value
        for b in batches:
            length, salt, rank = (np.asarray(b.column(b.schema.get_field_index(c)).to_numpy(zero_copy_only=False)) for c in ("length", "_salt", "_rank"))
            rank = rank + base[length, salt]
            s = seg[np.searchsorted(starts, length * (1 << 40) + rank, side="right") - 1]
            at = rank - s[:, 1]
            cols = [b.column(b.schema.get_field_index(c)) for c in names]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(s[:, 2] + at // s[:, 4]), pa.array(s[:, 3] + (at % s[:, 4]) * length)], [*names, "sequence_id", "offset"])

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in cuts.schema)
    return ranked.mapInArrow(run, f"{kinds}, sequence_id long, offset long")


def op10_pack_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(cut(pieces(table(spark, sf_dir, "documents"))))


QUERIES = {"op10_pack_sequences": op10_pack_sequences}
SQL: dict[str, str] = {}
