"""Toxicity by a small convolutional text classifier: hashed word embeddings, several filter widths, max pooling, in numpy.

The language is recognised from the text's words, and its own calibration makes 0.3 the threshold of each language. Null texts are empty; empty texts, very long ones
and rows that repeat are scored like any other; without labelled rows of both classes every score is the share of toxic rows; other columns pass through.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, held_out, table

WORD = re.compile(r"[^\W\d_]+")
BUCKETS, DIM, WIDTHS, FILTERS = 1 << 16, 12, (1, 2, 3), 8
PREFIXES = (4, 5)
THRESHOLD = 0.3


def features(word: str) -> list[int]:
    """Buckets of a word: itself and its first letters, so that forms never seen share what their stem has learnt."""
    return [zlib.crc32(x.encode("utf-8", "surrogatepass")) % (BUCKETS - 1) + 1 for x in (word, *(f"{word[:n]}_{n}" for n in PREFIXES))]


def words_of(text: str | None) -> list[str]:
    return WORD.findall((text or "").lower())


class Responses:
    """Each known word's share of every filter position, so that a convolution is a sum of look-ups; what is kept is bounded."""

    def __init__(self, net: Network, keep: int = 100_000):
        self.net, self.keep = net, keep
        self.clear()

    def clear(self) -> None:
        self.row: dict[str, int] = {}
        self.size = sum(WIDTHS) * FILTERS + len(self.net.langs)
        self.table = np.zeros((1024, self.size), np.float32)

    def rows(self, text: str | None) -> np.ndarray:
        words = words_of(text)
        get = self.row.get
        at = list(map(get, words))
        if None in at:
            new = list(dict.fromkeys(w for w, k in zip(words, at) if k is None))
            if len(self.row) + len(new) > self.keep and self.row:
                self.clear()
                return self.rows(text)
            first = len(self.row) + 1  # row 0 is padding
            while first + len(new) > len(self.table):
                self.table = np.concatenate([self.table, np.zeros_like(self.table)])
            for s in range(0, len(new), 4096):
                at = np.array([features(w) for w in new[s : s + 4096]])
                e = self.net.emb[at].sum(1)
                self.table[first + s : first + s + len(e)] = np.concatenate([*(np.einsum("vd,df->vf", e, f[j]) for f in self.net.filters for j in range(len(f))), self.net.lang_weight[at].sum(1)], axis=1)
            self.row.update(zip(new, range(first, first + len(new))))
            at = list(map(self.row.get, words))
        return np.array(at, dtype=np.int32)


class Network:
    """Word -> sum of its buckets' embeddings -> filters of each width -> maximum over the text -> logistic output."""

    def __init__(self, seed: int = 42):
        rng = np.random.default_rng(seed)
        self.emb = rng.normal(0, 0.05, (BUCKETS, DIM)).astype(np.float32)
        self.emb[0] = 0
        self.filters = [rng.normal(0, 0.1, (w, DIM, FILTERS)).astype(np.float32) for w in WIDTHS]
        self.bias = [np.zeros(FILTERS, np.float32) for _ in WIDTHS]
        self.out = np.full(len(WIDTHS) * FILTERS, 0.05, np.float32)
        self.const = np.float32(-2.0)
        self.langs: list[str] = []
        self.lang_weight = np.zeros((BUCKETS, 0), np.float32)
        self.scale, self.shift = 1.0, np.zeros(1)

    def logit(self, text: str | None, known: Responses, chunk: int = 1 << 14) -> tuple[float, int]:
        """From the maximum of each filter over the whole text, and the language recognised (-1: none); a text shorter than a filter is padded."""
        ids = known.rows(text)
        lang = -1
        if self.langs and len(ids):
            lang = int(known.table[np.unique(ids), sum(WIDTHS) * FILTERS :].sum(0).argmax())
        out, col = [], 0
        for w, b in zip(WIDTHS, self.bias):
            x = (np.unique(ids) if w == 1 and len(ids) else ids) if len(ids) >= w else np.concatenate([ids, np.zeros(w - len(ids), ids.dtype)])
            best = np.full(FILTERS, -np.inf, np.float32)
            for s in range(0, len(x) - w + 1, chunk):
                e = min(s + chunk, len(x) - w + 1)
                part = known.table[:, col : col + w * FILTERS]
                r = part[x[s:e], :FILTERS]
                for k in range(1, w):
                    r = r + part[x[s + k : e + k], k * FILTERS : (k + 1) * FILTERS]
                best = np.maximum(best, r.max(0))
            col += w * FILTERS
            out.append(np.maximum(best + b, 0))
        return float(np.concatenate(out) @ self.out + self.const), lang

    def calibrated(self, logits: list[tuple[float, int]]) -> np.ndarray:
        """Probabilities; the last shift is that of texts without a recognised language."""
        z, lang = np.array([x for x, _ in logits], dtype=float), np.array([k for _, k in logits], dtype=int)
        return 1 / (1 + np.exp(-np.clip(self.scale * z + self.shift[lang], -40, 40)))

    def learn_languages(self, texts: list[list[str]], langs: list[str | None]) -> None:
        """Log shares of the buckets of each language's texts, for a naive Bayes vote of a text's different words."""
        self.langs = sorted({x for x in langs if x is not None})
        count = np.ones((BUCKETS, len(self.langs)))
        for words, lang in zip(texts, langs):
            if lang is not None and words:
                np.add.at(count[:, self.langs.index(lang)], np.array([features(w) for w in set(words)]).ravel(), 1)
        share = np.log(count / count.sum(0)) if self.langs else count
        self.lang_weight = (share - share.mean(1, keepdims=True) if self.langs else share).astype(np.float32)

    def start(self, feats: list[np.ndarray], y: np.ndarray) -> None:
        """First embedding axis: how far a bucket's share of toxic texts lies from the mean, in standard deviations; every filter starts along it."""
        one, all_ = np.zeros(BUCKETS), np.zeros(BUCKETS)
        for f, t in zip(feats, y):
            u = np.unique(f)
            all_[u] += 1
            one[u] += t
        rate = y.mean()
        z = (one - all_ * rate) / np.sqrt(all_ * rate * (1 - rate) + 1.0)
        self.emb[:, 0] = np.clip(z, -8, 8) / 8
        self.emb[0] = 0
        for f in self.filters:
            f[:, 0, :] = 1.0

    def fit(self, texts: list[list[str]], y: np.ndarray, rounds: int = 5, batch: int = 32, rate: float = 0.03, seed: int = 42) -> None:
        """Adagrad on the logistic loss, from `start`. A word's repeats add nothing to a maximum of width one, so only the
        wider filters look at every position."""
        rng = np.random.default_rng(seed)
        vocab: dict[str, int] = {}
        texts = [np.array([vocab.setdefault(w, len(vocab) + 1) for w in t], dtype=np.int64) for t in texts]
        feat = np.zeros((len(vocab) + 1, 1 + len(PREFIXES)), dtype=np.int64)
        for w, k in vocab.items():
            feat[k] = features(w)
        self.start([feat[t].ravel() for t in texts], y)
        sums = [np.full_like(x, 1e-3) for x in (self.emb, *self.filters, *self.bias, self.out)]
        const_sum = 1e-3
        uniq = [np.unique(t) if len(t) else np.zeros(1, np.int64) for t in texts]
        texts = [t if len(t) >= max(WIDTHS) else np.concatenate([t, np.zeros(max(WIDTHS) - len(t), np.int64)]) for t in texts]
        for r in range(rounds):
            lr = rate / (1 + 0.5 * r)
            for part in np.array_split(rng.permutation(len(texts)), max(1, len(texts) // batch)):
                g_f, g_b, g_o = [np.zeros_like(f) for f in self.filters], [np.zeros_like(b) for b in self.bias], np.zeros_like(self.out)
                where, g_e, g_c = [], [], 0.0
                for d in part:
                    hidden, at, e_u = [], [], self.emb[feat[uniq[d]]].sum(1)
                    e_t = e_u[np.searchsorted(uniq[d], texts[d])] if texts[d].min() > 0 else self.emb[feat[texts[d]]].sum(1)
                    for k, f in enumerate(self.filters):
                        x, e = (uniq[d], e_u) if len(f) == 1 else (texts[d], e_t)
                        m = len(x) - len(f) + 1
                        z = e[:m] @ f[0]
                        for j in range(1, len(f)):
                            z += e[j : j + m] @ f[j]
                        p = z.argmax(0)
                        at.append((x, e, p))
                        hidden.append(z[p, np.arange(FILTERS)] + self.bias[k])
                    h = np.maximum(np.concatenate(hidden), 0)
                    p = 1 / (1 + np.exp(-np.clip(h @ self.out + self.const, -30, 30)))
                    g = float(p - y[d]) / len(part)
                    g_o += g * h
                    g_c += g
                    for k, f in enumerate(self.filters):
                        gh = g * self.out[k * FILTERS : (k + 1) * FILTERS] * (hidden[k] > 0)
                        g_b[k] += gh
                        x, e, pos = at[k]
                        for j in range(len(f)):
                            g_f[k][j] += e[pos + j].T * gh
                            for c in range(feat.shape[1]):
                                where.append(feat[x[pos + j], c])
                                g_e.append((f[j] * gh).T)
                params, grads = (*self.filters, *self.bias, self.out), (*g_f, *g_b, g_o)
                for i, (x, gr) in enumerate(zip(params, grads)):
                    sums[i + 1] += gr * gr
                    x -= lr * gr / np.sqrt(sums[i + 1])
                word, back = np.unique(np.concatenate(where), return_inverse=True)
                ge = np.zeros((len(word), DIM), np.float32)
                np.add.at(ge, back, np.concatenate(g_e))
                ge[word == 0] = 0
                sums[0][word] += ge * ge
                self.emb[word] -= lr * ge / np.sqrt(sums[0][word])
                const_sum += g_c * g_c
                self.const -= np.float32(lr * g_c / np.sqrt(const_sum))

    def calibrate(self, logits: list[tuple[float, int]], y: np.ndarray, rounds: int = 200, pull: float = 4.0) -> None:
        """Platt scaling on texts that were not fitted on: one scale, and for each recognised language a shift that `pull` draws towards
        the common one, so that a language with few toxic texts stays near it."""
        z, lang = np.array([x for x, _ in logits]), np.array([k for _, k in logits])
        a, b = 1.0, 0.0
        target = np.where(y == 1, (y.sum() + 1) / (y.sum() + 2), 1 / ((1 - y).sum() + 2))
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-np.clip(a * z + b, -40, 40)))
            g = p - target
            w = np.maximum(p * (1 - p), 1e-6)
            h = np.array([[(w * z * z).sum() + 1e-3, (w * z).sum()], [(w * z).sum(), w.sum() + 1e-3]])
            step = np.linalg.solve(h, [(g * z).sum() + 1e-3 * (a - 1), g.sum()])
            a, b = a - step[0], b - step[1]
            if np.abs(step).max() < 1e-8:
                break
        self.scale = float(max(a, 1e-3))
        self.shift = np.full(len(self.langs) + 1, float(b))
        for k in range(len(self.langs)):
            own, x = lang == k, float(b)
            for _ in range(rounds if own.any() else 0):
                p = 1 / (1 + np.exp(-np.clip(self.scale * z[own] + x, -40, 40)))
                step = ((p - target[own]).sum() + pull * (x - b)) / (np.maximum(p * (1 - p), 1e-6).sum() + pull)
                x -= step
                if abs(step) < 1e-8:
                    break
            self.shift[k] = x

    def thresholds(self, score: float = THRESHOLD) -> dict[str, float]:
        """The network's output from which on a text of each language is toxic."""
        return {lang: float((np.log(score / (1 - score)) - self.shift[k]) / self.scale) for k, lang in enumerate(self.langs)}


def labelled_sample(docs: DataFrame, labels: DataFrame, sample: int, most_chars: int) -> list:
    """doc_id, text, lang, toxic of at most `sample` labelled documents that may be learnt from, those with the smallest hash of their id, until
    their texts hold `most_chars` characters (the first is always there). Of repeated ids the least text counts; null texts are left out."""
    pick = (
        labels.where(~held_out()).where("toxic is not null and doc_id is not null").groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    )
    lang = F.col("lang") if "lang" in docs.columns else F.lit(None).cast("string")
    texts = docs.where("text is not null").select("doc_id", F.struct("text", lang.alias("lang")).alias("x")).join(F.broadcast(pick), "doc_id")  # at most `sample` narrow rows
    some = cut(texts.groupBy("doc_id").agg(F.min("x").alias("x"), F.max("toxic").alias("toxic")).select("doc_id", "x.text", "x.lang", "toxic"))
    so_far = F.sum(F.length("text").cast("long")).over(Window.orderBy(F.xxhash64("doc_id"), "doc_id"))  # over at most `sample` rows
    sizes = some.select("doc_id", (so_far - F.length("text")).alias("before")).where(F.col("before") < most_chars).select("doc_id")
    return some.join(F.broadcast(sizes), "doc_id").collect()


def train(docs: DataFrame, labels: DataFrame, sample: int = 6000, most_chars: int = 64 << 20) -> tuple[Network, dict[str, float]]:
    """A network and the threshold of its output for each language, from docs (doc_id, text, lang) and labels (doc_id, toxic) that may be learnt from.

    The fit uses at most `sample` labelled documents and `most_chars` characters, see `labelled_sample`; whole texts. A fifth of them only
    calibrates: scores become probabilities, by language as recognised from the text. No labelled rows of both classes: all scores are the share of toxic rows."""
    rows = sorted(labelled_sample(docs, labels, sample, most_chars), key=lambda r: (zlib.crc32(str(r["doc_id"]).encode()), r["doc_id"]))
    net = Network()
    y = np.array([min(max(r["toxic"], 0), 1) for r in rows], dtype=float)
    if len(rows) < 10 or len(set(y.tolist())) < 2:
        net.out[:] = 0
        share = (y.sum() + 0.5) / (len(y) + 1)
        net.const = np.float32(np.log(share / (1 - share)))
        return net, {}
    words = [words_of(r["text"]) for r in rows]
    check = np.arange(len(rows)) % 5 == 0
    if len(set(y[check].tolist())) < 2:
        check = np.zeros(len(rows), bool)
    fit = np.flatnonzero(~check)
    net.learn_languages([words[i] for i in fit], [rows[i]["lang"] for i in fit])
    net.fit([words[i] for i in fit], y[fit])
    by = check if check.any() else ~check
    known = Responses(net)
    net.calibrate([net.logit(rows[i]["text"], known) for i in np.flatnonzero(by)], y[by])
    return net, net.thresholds()


def score(docs: DataFrame, net: Network) -> DataFrame:
    """All columns of docs and score (0 to 1) from the whole text alone; null and empty texts are scored as empty."""
    known = docs.sparkSession.sparkContext.broadcast(net)
    kept = [c for c in docs.columns if c != "score"]
    at = kept.index("text")

    def run(batches):
        net = known.value
        responses = Responses(net)
        for b in batches:
            p = net.calibrated([net.logit(t.as_py(), responses) for t in b.column(at)])
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(p, pa.float64())], [*kept, "score"])

    narrow = docs.select(*kept)
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in narrow.schema)
    return narrow.mapInArrow(run, f"{kinds}, score double")


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    net, _ = train(docs, table(spark, sf_dir, "labels"))  # its thresholds by language are where the score is 0.3
    out = score(docs.select("doc_id", "text"), net)
    return out.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


QUERIES = {"op9_toxicity": op9_toxicity}
SQL: dict[str, str] = {}
