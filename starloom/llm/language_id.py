"""Language identification by rank-order profiles: out-of-place distance of a document's most frequent n-grams."""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import held_out, table

WORD = re.compile(r"[^\W\d_]+")
TOP = 400
UNKNOWN = "und"


def gram_counts(words: list[str], chunk: int = 200_000) -> tuple[np.ndarray, np.ndarray]:
    """Grams of one to three code points (21 bits each) of all words between blanks, sorted, and how often each occurs."""
    parts = []
    for i in range(0, len(words), chunk):  # bounded memory for very long texts
        cp = np.frombuffer(f" {' '.join(words[i : i + chunk])} ".encode("utf-32-le", "surrogatepass"), dtype="<u4").astype(np.int64)
        letter = cp != 32
        pair = cp[:-1] | (cp[1:] << 21)
        triple = (pair[:-1] | (cp[2:] << 42))[letter[1:-1]]  # none across a blank
        g = np.sort(np.concatenate([cp[letter], pair, triple]))
        at = np.flatnonzero(np.r_[True, g[1:] != g[:-1]])
        parts.append((g[at], np.diff(np.r_[at, len(g)])))
    if len(parts) == 1:
        return parts[0]
    g, back = np.unique(np.concatenate([p[0] for p in parts]), return_inverse=True)
    return g, np.bincount(back, weights=np.concatenate([p[1] for p in parts])).astype(np.int64)


def most_frequent(g: np.ndarray, n: np.ndarray, top: int) -> np.ndarray:
    """The `top` most frequent grams in order, equal ones by gram."""
    if len(g) > top:
        enough = n >= np.partition(n, len(n) - top)[len(n) - top]
        g, n = g[enough], n[enough]
    return g[np.argsort(-n, kind="stable")[:top]]


def words_of(text: str | None) -> list[str]:
    return WORD.findall((text or "").lower())


def profiles(docs: DataFrame, top: int = TOP) -> DataFrame:
    """lang, gram, rank (0-based) of each language's `top` most frequent grams over all the given texts; ties by gram."""

    def run(batches):
        for b in batches:
            words: dict[str, list[str]] = {}
            for lang, text in zip(b.column(0).to_pylist(), b.column(1)):
                words.setdefault(lang, []).extend(words_of(text.as_py()))
            for lang, w in words.items():
                if w:
                    g, n = gram_counts(w)
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(g), pa.string()), pa.array(g), pa.array(n)], ["lang", "gram", "n"])

    counts = docs.where("lang is not null").select("lang", "text").mapInArrow(run, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "gram"))
    return counts.withColumn("rank", rank - 1).where(F.col("rank") < top).select("lang", "gram", "rank")


def predict(docs: DataFrame, profile_rows: DataFrame, top: int = TOP) -> DataFrame:
    """doc_id, lang_pred, score of every text. Null texts and texts without a letter get `und` and 0.

    score: how much nearer the best profile is than the farthest possible, 0 to 1. Equal distances go to the language that
    sorts first. profile_rows has `top` rows a language, so what is sent to the executors is bounded by the languages."""
    table_of: dict[str, list] = {}
    for r in profile_rows.collect():
        table_of.setdefault(r["lang"], []).append((r["gram"], r["rank"]))
    langs = sorted(table_of)
    ready = [(np.array([g for g, _ in sorted(table_of[k])], dtype=np.int64), np.array([r for _, r in sorted(table_of[k])], dtype=np.int64)) for k in langs]
    known = docs.sparkSession.sparkContext.broadcast((langs, ready))

    def run(batches):
        langs, ready = known.value
        for b in batches:
            pred, score = [], []
            for text in b.column(1):
                words = words_of(text.as_py())
                if not langs or not any(c.isalpha() for w in words for c in w):
                    pred.append(UNKNOWN), score.append(0.0)
                    continue
                g = most_frequent(*gram_counts(words), top)
                place = np.arange(len(g))
                away = []
                for keys, ranks in ready:
                    at = np.minimum(np.searchsorted(keys, g), len(keys) - 1)
                    away.append(int(np.where(keys[at] == g, np.minimum(np.abs(ranks[at] - place), top), top).sum()))
                k = int(np.argmin(away))
                pred.append(langs[k])
                score.append(1.0 - away[k] / (top * len(g)))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(pred, pa.string()), pa.array(score, pa.float64())], ["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, lang_pred string, score double")


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out = predict(docs, profiles(docs.where(~held_out())))
    return out.select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


QUERIES = {"op2_language_id": op2_language_id}
SQL: dict[str, str] = {}
