"""Personal data: high-recall generators propose overlapping spans, boosted trees judge format and context, calibrated thresholds select.

Everything per document is a built-in function of its row; the trees are fitted on the driver from counts of feature
vectors (a finite set, whatever the corpus holds) and applied as CASE expressions. Labels are weak: matches of the base forms (for
secrets: values that are named as such) are known positives, what a kind's own rules refute is negative, the rest is unlabelled and judged.

Null texts are empty; empty texts have no span; rows that repeat are judged alike; extra columns, whatever their names, pass through.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, table

KINDS = ("email", "ip", "card", "phone", "secret")  # the first four have base forms
MARK, INSTEAD = "\u0001", "\u0002"
PRECISION = 0.95

# Base forms. Possessive and anchored at the start of a run, they give the leftmost matches of the plain forms in linear time.
BASE = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
# Generators: wider forms, whose spans may overlap. Written-out addresses, numbers of any grouping, single numbers of a run, long mixed strings.
WIDE = (
    ("email", r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++(?:@|\x20?[\[(]at[\])]\x20?)[A-Za-z0-9-]++(?:(?:\.|\x20?[\[(]dot[\])]\x20?)[A-Za-z0-9-]++)++"),
    ("ip", r"(?<![0-9.])[0-9]++(?:\.[0-9]++){3,}+"),
    ("ip", r"(?<![0-9])[0-9]{1,3}+(?:\.[0-9]{1,3}+){3}+(?![0-9])"),
    ("card", r"(?<![0-9])[0-9](?:[\x20-]?[0-9]){12,}+"),
    ("card", r"(?<![0-9])[0-9]{13,19}+(?![0-9])"),
    ("phone", r"(?<![0-9A-Za-z])\+?\(?[0-9]++(?:[\x20.()-]{1,2}[0-9]++)++"),
    ("secret", r"(?<![A-Za-z0-9_+/=-])[A-Za-z0-9_+/=-]{20,}+"),
)
HINT = {"email": r"@|[\[(]at[\])]", "ip": r"[0-9]\.[0-9]", "card": r"[0-9](?:[\x20-]?[0-9]){12}", "phone": r"[0-9][\x20().0-9-]{5}", "secret": r"[A-Za-z0-9_+/=-]{20}"}
CUE = r"(?i)(mail|e-mail|contact|write|ip|addr|host|server|card|visa|pay|account|tel|phone|call|fax|mobile|token|secret|key|passw\w*|pwd)[^A-Za-z]*$"
NAMED = r"(?i)(token|secret|key|passw\w*|pwd)\x20?[=:]\x20?[\"']?$"
FEATURES = ("digits", "groups", "separator", "before", "cue", "valid", "first")


def _digits(p: Column) -> Column:
    return F.regexp_replace(p, "[^0-9]", "")


def _passes(kind: str, p: Column) -> Column:
    """Whether a base match counts."""
    n = F.length(_digits(p))
    if kind == "email":
        return F.lit(True)
    if kind == "ip":
        return F.forall(F.split(p, r"\."), lambda x: F.length(F.regexp_replace(x, "^0+", "")) <= 3) & F.forall(F.split(p, r"\."), lambda x: F.coalesce(F.try_to_number(F.right(x, F.lit(3)), F.lit("999")), F.lit(0)) <= 255)
    if kind == "card":
        return n.between(16, 19) & F.call_function("luhn_check", _digits(p))
    return n.between(8, 15)


def _valid(kind: str, p: Column) -> Column:
    """A check that helps to judge candidates and that the base form doesn't state alone."""
    if kind == "email":
        return p.rlike(r"[A-Za-z]{2,6}$")
    if kind == "ip":
        return F.size(F.split(p, r"\.")) == 4
    if kind == "card":
        return F.call_function("luhn_check", _digits(p))
    if kind == "secret":
        return p.rlike("[0-9]") & p.rlike("[A-Za-z]")
    return p.rlike(r"[0-9]{3}[\x20.)-]{1,2}[0-9]{3}[\x20.-][0-9]{4}$")


def _refuted(kind: str, p: Column) -> Column:
    """Whether the kind's own rules speak against a candidate that is no base match."""
    n = F.length(_digits(p))
    if kind == "email":
        return ~_valid(kind, p)
    if kind == "ip":
        return F.exists(F.split(p, r"\."), lambda x: (F.length(x) > 3) | (F.coalesce(F.try_to_number(F.right(x, F.lit(3)), F.lit("999")), F.lit(0)) > 255))
    if kind == "card":
        return ~n.between(13, 19) | ~_valid(kind, p)
    if kind == "secret":  # one alphabet only, or words joined by signs
        return ~_valid(kind, p) | p.rlike(r"[A-Za-z]{3,}[-_/][A-Za-z]{3,}")
    return ~n.between(8, 15) | p.rlike(r"^[0-9]{1,3}(\.[0-9]{1,3}){2,}$|^[0-9]{4}-[0-9]{1,2}-[0-9]{1,2}|^[0-9]{1,2}[.-][0-9]{1,2}[.-][0-9]{2,4}")


def _walk(text: Column, kind: str, pattern: str, keep, build, kind_of_row: str) -> Column:
    """Array of what `build` makes of each kept match, with its place; one pass along the pieces between matches."""
    pieces = F.split(F.regexp_replace(text, pattern, f"{MARK}$0{MARK}"), MARK)
    empty = F.expr(f"cast(array() as array<{kind_of_row}>)")
    zero = F.struct(F.lit(0).alias("at"), F.lit(False).alias("odd"), F.lit("").alias("last"), empty.alias("out"))

    def step(acc, p):
        end = acc["at"] + F.length(p)
        hit = acc["odd"] & keep(p)
        return F.struct(
            end.alias("at"), (~acc["odd"]).alias("odd"), F.when(acc["odd"], F.lit("")).otherwise(F.right(p, F.lit(24))).alias("last"),
            F.when(hit, F.concat(acc["out"], F.array(build(p, acc["at"], end, acc["last"])))).otherwise(acc["out"]).alias("out"),
        )

    return F.when(text.rlike(HINT[kind]), F.aggregate(pieces, zero, step, lambda acc: acc["out"])).otherwise(empty)


def _plain(kind: str, p: Column) -> Column:
    """A candidate without what tells a base form: country code, or the way the at sign and dots are written."""
    if kind == "phone":
        return F.regexp_replace(p, r"^\+[0-9]{1,3}[\x20.-]*", "")
    if kind == "email":
        return F.regexp_replace(F.regexp_replace(p, r"\x20?[\[(]at[\])]\x20?", "@"), r"\x20?[\[(]dot[\])]\x20?", ".")
    return p


SPAN = "struct<kind:int,s:int,e:int>"
CANDIDATE = "struct<kind:int,s:int,e:int," + ",".join(f"{f}:int" for f in FEATURES) + ",no:boolean,named:boolean>"
NONE = f"cast(array() as array<{SPAN}>)"


def _clean(text: Column) -> Column:
    text = F.coalesce(text, F.lit(""))
    return F.when(F.contains(text, F.lit(MARK)), F.translate(text, MARK, INSTEAD)).otherwise(text)


def spot(docs: DataFrame, text: str = "text") -> DataFrame:
    """row (all columns of docs), text, base (spans of the base forms) and cand (candidates with features), both by kind and place. Null text is empty."""
    x = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), F.col(text).alias("text"))
    t = _clean(F.col("text"))
    base, cand = [], []
    for kind in BASE:
        k = KINDS.index(kind)
        base.append(_walk(t, kind, BASE[kind], lambda p, kind=kind: _passes(kind, p), lambda p, s, e, last, k=k: F.struct(F.lit(k).alias("kind"), s.alias("s"), e.alias("e")), SPAN))
    for kind, pattern in WIDE:

        def features(p, s, e, last, k=KINDS.index(kind), kind=kind):
            bare = _plain(kind, p)
            n = F.length(_digits(bare))
            before = F.when(last == "", 0).when(last.rlike(r"\s$"), 1).when(last.rlike(r"[\p{L}0-9]$"), 2).otherwise(3)
            separator = F.when(F.contains(bare, F.lit("(")), 4).when(F.contains(bare, F.lit("-")), 2).when(F.contains(bare, F.lit(" ")), 1).when(F.contains(bare, F.lit(".")), 3).otherwise(0)
            cue = F.lit(0) if kind == "secret" else F.when(last.rlike(CUE), 1).otherwise(0)  # a secret's name is its label
            values = (
                F.least(n, F.lit(20)), F.least(F.size(F.split(bare, "[^0-9]+")), F.lit(7)), separator, before, cue,
                F.when(_valid(kind, bare), 1).otherwise(0), F.coalesce(F.left(_digits(bare), F.lit(1)).try_cast("int"), F.lit(10)),
            )
            named = last.rlike(NAMED) & ~_refuted(kind, p) if kind == "secret" else F.lit(False)
            return F.struct(F.lit(k).alias("kind"), s.alias("s"), e.alias("e"), *(v.cast("int").alias(f) for v, f in zip(values, FEATURES)), _refuted(kind, p).alias("no"), named.alias("named"))

        wide = (lambda p: F.length(_digits(p)).between(7, 19)) if kind == "phone" else (lambda p: F.lit(True))
        cand.append(_walk(t, kind, pattern, wide, features, CANDIDATE))
    return x.select("row", "text", F.concat(*base).alias("base"), F.array_distinct(F.concat(*cand)).alias("cand"))


def may_hold(text: Column) -> Column:
    """False only for texts without any candidate or base span: each holds a digit, an at sign or a written-out one."""
    return F.coalesce(text.rlike(r"[0-9@]|[\[(]at[\])]"), F.lit(False))


class Boosted:
    """Gradient-boosted trees of depth three on whole-number features, from counts of positive and other candidates."""

    def __init__(self, rounds: int = 12, rate: float = 0.4, depth: int = 3):
        self.rounds, self.rate, self.depth = rounds, rate, depth
        self.start, self.trees = 0.0, []

    def _grow(self, x, g, h, depth):
        leaf = float(self.rate * g.sum() / (h.sum() + 1.0))
        if depth == 0 or len(x) < 2:
            return leaf
        best, parent = None, g.sum() ** 2 / (h.sum() + 1.0)
        for f in range(x.shape[1]):
            order = np.argsort(x[:, f], kind="stable")
            v, cg, ch = x[order, f], np.cumsum(g[order]), np.cumsum(h[order])
            at = np.flatnonzero(v[1:] > v[:-1])
            if len(at):
                gain = cg[at] ** 2 / (ch[at] + 1.0) + (cg[-1] - cg[at]) ** 2 / (ch[-1] - ch[at] + 1.0) - parent
                i = int(np.argmax(gain))
                if gain[i] > 1e-6 and (best is None or gain[i] > best[0] + 1e-12):
                    best = (gain[i], f, int(v[at[i]]))
        if best is None:
            return leaf
        _, f, cutoff = best
        low = x[:, f] <= cutoff
        return (f, cutoff, self._grow(x[low], g[low], h[low], depth - 1), self._grow(x[~low], g[~low], h[~low], depth - 1))

    def fit(self, x: np.ndarray, yes: np.ndarray, no: np.ndarray) -> Boosted:
        self.start = float(np.log((yes.sum() + 0.5) / (no.sum() + 0.5)))
        score = np.full(len(x), self.start)
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-score))
            tree = self._grow(x, yes * (1 - p) - no * p, (yes + no) * p * (1 - p), self.depth)
            self.trees.append(tree)
            score += np.array([self._one(tree, row) for row in x])
        return self

    @staticmethod
    def _one(tree, row) -> float:
        while isinstance(tree, tuple):
            tree = tree[2] if row[tree[0]] <= tree[1] else tree[3]
        return tree

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.array([self.start + sum(self._one(t, row) for t in self.trees) for row in x])

    def column(self, of) -> Column:
        """The score as one SQL expression; of: the column of a feature."""

        def branch(tree):
            return F.lit(float(tree)) if not isinstance(tree, tuple) else F.when(of(FEATURES[tree[0]]) <= tree[1], branch(tree[2])).otherwise(branch(tree[3]))

        total = F.lit(self.start)
        for t in self.trees:
            total = total + branch(t)
        return total


def _overlaps(c: Column, spans: Column) -> Column:
    return F.exists(spans, lambda b: (b["s"] < c["e"]) & (c["s"] < b["e"]))


def fit(spotted: DataFrame, precision: float = PRECISION, quantile: float = 0.05) -> dict[int, tuple[Boosted, float]]:
    """Trees and a threshold for each kind, from all candidates of all documents.

    Positive: candidates on a base span of their kind, and secrets that are named as such. Negative: others that their kind's rules refute. Trees learn
    from four fifths of the texts. The threshold is the least score from which on `precision` of the labelled candidates of the last fifth are positive; where no
    negative is among them, the score that all but `quantile` of its positives reach. The features don't tell the base form itself, so
    look-alikes of known positives pass. A kind without positives gets no trees and adds nothing."""
    on_base = lambda c: F.exists("base", lambda b: (b["kind"] == c["kind"]) & (b["s"] < c["e"]) & (c["s"] < b["e"]))
    one = F.explode(F.transform("cand", lambda c: F.struct(c.alias("c"), (on_base(c) | c["named"]).alias("yes"))))
    fold = F.pmod(F.crc32(_clean(F.col("text")).cast("binary")), F.lit(5)) == 0
    labelled = spotted.where(F.size("cand") > 0).select(fold.alias("check"), one.alias("x")).where("x.yes or x.c.no")
    counts = labelled.groupBy("check", "x.c.kind", *(f"x.c.{f}" for f in FEATURES)).agg(F.sum(F.col("x.yes").cast("long")).alias("yes"), F.sum((~F.col("x.yes")).cast("long")).alias("no"))
    rows = counts.collect()  # at most one row per feature vector: 21 x 8 x 5 x 4 x 2 x 2 x 11 for each kind and fold
    vector = lambda rs: np.array([[r[f] for f in FEATURES] for r in rs])
    out = {}
    for k in range(len(KINDS)):
        part = sorted((r for r in rows if r["kind"] == k and not r["check"]), key=lambda r: tuple(r[f] for f in FEATURES))
        yes, no = (np.array([r[c] for r in part], dtype=float) for c in ("yes", "no"))
        if not yes.sum():
            continue
        trees = Boosted().fit(vector(part), yes, no)
        held = [r for r in rows if r["kind"] == k and r["check"]]
        held = held if any(r["yes"] for r in held) else part
        out[k] = (trees, threshold(trees.score(vector(held)), np.array([r["yes"] for r in held], dtype=float), np.array([r["no"] for r in held], dtype=float), precision, quantile))
    return out


def threshold(s: np.ndarray, yes: np.ndarray, no: np.ndarray, precision: float, quantile: float) -> float:
    """The least score from which on the share of positives is `precision`; infinite where none is, a quantile of the positives' where no negative is."""
    if not no.sum():
        order = np.argsort(s)
        return float(s[order][np.searchsorted(np.cumsum(yes[order]), quantile * yes.sum())]) - 1e-9
    scores = np.unique(s)[::-1]
    good = [x for x in scores if yes[s >= x].sum() >= precision * (yes + no)[s >= x].sum()]
    return float(min(good)) - 1e-9 if good else float("inf")


def choose(spotted: DataFrame, model: dict[int, tuple[Boosted, float]]) -> DataFrame:
    """Adds spans: the base spans and, clear of them, candidates whose score reaches their kind's threshold; of overlapping ones the best scored, then the longest."""
    usable = {k: m for k, m in model.items() if np.isfinite(m[1])}

    def scored(c):
        s = F.lit(-1.0)
        for k, (trees, least) in usable.items():
            s = F.when(c["kind"] == k, trees.column(lambda f: c[f]) - least).otherwise(s)
        return F.struct((-s).alias("loss"), (c["s"] - c["e"]).alias("short"), c["kind"].alias("kind"), c["s"].alias("s"), c["e"].alias("e"))

    clear = F.filter("cand", lambda c: ~_overlaps(c, F.col("base")))
    new = F.array_sort(F.filter(F.transform(clear, scored), lambda c: c["loss"] <= 0))
    added = F.aggregate(new, F.expr(NONE), lambda acc, c: F.when(_overlaps(c, acc), acc).otherwise(F.concat(acc, F.array(F.struct(c["kind"].alias("kind"), c["s"].alias("s"), c["e"].alias("e"))))))
    return spotted.withColumn("spans", F.array_sort(F.concat("base", F.when(F.size(clear) > 0, added).otherwise(F.expr(NONE)))))


def digest(spans: str) -> Column:
    """kind:start:end of the spans, comma-joined."""
    names = F.array(*(F.lit(k) for k in KINDS))
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.element_at(names, x["kind"] + 1), x["s"].cast("string"), x["e"].cast("string"))), ",")


def redact(docs: DataFrame, model: dict[int, tuple[Boosted, float]] | None = None) -> DataFrame:
    """docs with every span replaced by its kind in brackets; overlapping spans become one. Null texts stay null.

    Texts that may hold a span are spotted once and kept; all others pass by."""
    some = may_hold(F.col("text"))
    spotted = cut(spot(docs.where(some)))
    found = choose(spotted, fit(spotted) if model is None else model)
    names = F.array(*(F.lit(f"[{k.upper()}]") for k in KINDS))
    by_place = F.array_sort(F.transform("spans", lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), x["kind"].alias("kind"))))
    zero = F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<string>)").alias("out"))

    def step(acc, x):
        fresh = x["s"] >= acc["at"]
        return F.struct(
            F.greatest(acc["at"], x["e"]).alias("at"),
            F.when(fresh, F.concat(acc["out"], F.array(F.substring(F.col("text"), acc["at"] + 1, x["s"] - acc["at"]), F.element_at(names, x["kind"] + 1)))).otherwise(acc["out"]).alias("out"),
        )

    tail = lambda acc: F.array_join(F.concat(acc["out"], F.array(F.substring(F.col("text"), acc["at"] + 1, F.length("text") - acc["at"]))), "")
    text = F.when(F.size("spans") > 0, F.aggregate(by_place, zero, step, tail)).otherwise(F.col("text"))
    changed = found.select(*((text if c == "text" else F.col("row")[c]).alias(c) for c in docs.columns))
    return docs.where(~some).unionByName(changed)


def of_kind(kind: str) -> Column:
    """How many base spans are of the kind."""
    k = KINDS.index(kind)
    return F.size(F.filter("base", lambda b: b["kind"] == k)).cast("long")


def op1_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    spotted = cut(spot(table(spark, sf_dir, "documents").select("doc_id", "text")).select("row.doc_id", F.when(F.size("cand") > 0, F.col("text")).alias("text"), "base", "cand"))
    out = choose(spotted, fit(spotted))
    return out.select("doc_id", *(of_kind(k).alias(f"n_{k}") for k in BASE), F.sha2(digest("base"), 256).alias("base_sha256"), digest("spans").alias("spans"))


QUERIES = {"op1_personal_data": op1_personal_data}
SQL: dict[str, str] = {}
