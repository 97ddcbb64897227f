"""Similarity functions, each a Column in whole millionths; the DuckDB text of each stands beside it."""

from __future__ import annotations

from pyspark.ml.classification import LogisticRegression
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.linalg import Matrices
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import ONE

# Pairs of words that stand for each other.
SYNONYMS = (("large", "big"), ("hot", "warm"), ("red", "crimson"), ("small", "little"), ("cold", "cool"), ("quick", "fast"))


def _text(x) -> Column:
    return F.lit(x) if isinstance(x, str) else x


def _ratio(top: Column, bottom: Column) -> Column:
    return F.when(bottom > 0, F.floor(top.cast("long") * ONE / bottom.cast("long")).cast("long")).otherwise(F.lit(0).cast("long"))


def same_label(a, q):
    return F.when(a == _text(q), ONE).otherwise(0).cast("long")


def same_label_ci(a, q):
    return F.when(F.lower(a) == F.lower(_text(q)), ONE).otherwise(0).cast("long")


def edit_ratio(a, q):
    x, y = F.lower(a), F.lower(_text(q))
    n = F.greatest(F.length(x), F.length(y)).cast("long")
    return F.coalesce(_ratio(n - F.levenshtein(x, y), n), F.lit(0).cast("long"))


def _tokens(x):
    return F.array_distinct(F.split(F.lower(x), "[^a-z0-9]+"))


def token_jaccard(a, q):
    x, y = _tokens(a), _tokens(_text(q))
    return F.coalesce(_ratio(F.size(F.array_intersect(x, y)), F.size(F.array_union(x, y))), F.lit(0).cast("long"))


def token_containment(a, q):
    x, y = _tokens(a), _tokens(_text(q))
    return F.coalesce(_ratio(F.size(F.array_intersect(x, y)), F.size(y)), F.lit(0).cast("long"))


def first_or_last_token(a, q):
    t = F.split(F.lower(a), " ")
    return F.when((t[0] == F.lower(_text(q))) | (F.element_at(t, -1) == F.lower(_text(q))), ONE).otherwise(0).cast("long")


def _grams(x):
    s = F.lower(x)
    return F.when(F.length(s) >= 3, F.array_distinct(F.transform(F.sequence(F.lit(1), F.length(s) - 2), lambda i: F.substring(s, i, F.lit(3))))).otherwise(F.array(s))


def trigram_jaccard(a, q):
    x, y = _grams(a), _grams(_text(q))
    return F.coalesce(_ratio(F.size(F.array_intersect(x, y)), F.size(F.array_union(x, y))), F.lit(0).cast("long"))


def initials(x):
    return F.array_join(F.transform(F.split(F.lower(x), " "), lambda w: F.left(w, F.lit(1))), "")


def initials_match(a, q):
    return F.when(initials(a) == F.lower(F.replace(_text(q), F.lit("."), F.lit(""))), ONE).otherwise(0).cast("long")


def prefix_abbrev(a, q):
    y = F.lower(F.replace(_text(q), F.lit("."), F.lit("")))
    return F.when(F.startswith(F.lower(a), y), _ratio(F.length(y), F.length(a))).otherwise(0).cast("long")


def soundex_match(a, q):
    return F.when(F.soundex(a) == F.soundex(_text(q)), ONE).otherwise(0).cast("long")


def synonym(a, q):
    """The label with every known word replaced by its synonym, compared without case."""
    x = F.concat(F.lit(" "), F.lower(a), F.lit(" "))
    y = F.concat(F.lit(" "), F.lower(_text(q)), F.lit(" "))
    for one, other in SYNONYMS:
        x, y = (F.replace(z, F.lit(f" {one} "), F.lit(f" {other} ")) for z in (x, y))
    return F.when(x == y, ONE).otherwise(0).cast("long")


def token_order_distance(a, q):
    """Share of the query's words that stand at the same place."""
    x, y = F.split(F.lower(a), " "), F.split(F.lower(_text(q)), " ")
    return _ratio(F.aggregate(F.zip_with(x, y, lambda u, v: F.when(u == v, 1).otherwise(0)), F.lit(0), lambda s, v: s + F.coalesce(v, F.lit(0))), F.greatest(F.size(x), F.size(y)))


def numeric_closeness(x, q: float, scale: float):
    return F.floor(F.greatest(F.lit(0.0), 1 - F.abs(x - q) / scale) * ONE).cast("long")


def unit_closeness(x, q: float, factor: float, scale: float):
    """Closeness after conversion to the query's unit."""
    return numeric_closeness(x * factor, q, scale)


def date_closeness(d, q: str, days: int):
    return _ratio(F.greatest(F.lit(0), F.lit(days) - F.abs(F.datediff(d, F.lit(q).cast("date")))), F.lit(days))


def cosine_embedding(x, y):
    dot = lambda u, v: F.aggregate(F.zip_with(u, v, lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda s, z: s + z)
    return dot(x, y) / F.sqrt(dot(x, x) * dot(y, y))


# Each type's parent, up to the root of all things.
TYPE_PARENT = {"customer": "party", "supplier": "party", "part": "goods", "order": "record", "nation": "place", "region": "place", "party": "thing", "goods": "thing", "record": "thing", "place": "thing"}


def type_line(kind: str) -> list[str]:
    """A type and its ancestors, the root last."""
    line = [kind]
    while line[-1] in TYPE_PARENT:
        line.append(TYPE_PARENT[line[-1]])
    return line


def same_type(kind, q: str):
    return same_label(kind, q)


def type_ancestor(kind, q: str):
    """Whether the query's type is the node's or one of its ancestors."""
    return F.when(kind.isin(sorted(k for k in {*TYPE_PARENT, *TYPE_PARENT.values()} if q in type_line(k))), ONE).otherwise(0).cast("long")


def type_steps(a: str, b: str) -> int:
    """Steps between two types over their nearest common ancestor."""
    x, y = type_line(a), type_line(b)
    return min((x.index(t) + y.index(t) for t in x if t in y), default=len(x) + len(y))


def ontology_distance(kind, q: str, farthest: int = 4):
    """One less the steps between the types, in parts of the farthest; types that the tree lacks are as far as can be."""
    out = F.lit(0)
    for t in sorted({*TYPE_PARENT, *TYPE_PARENT.values()}):
        out = F.when(kind == t, max(0, farthest - type_steps(t, q)) * ONE // farthest).otherwise(out)
    return out.cast("long")


def degree_prior(degree, largest):
    """How well connected a node is, as a share of the largest degree."""
    return _ratio(degree, largest)


def relation_synonym(a, q):
    """Relations whose names agree up to synonyms, underscores read as blanks."""
    spaced = lambda x: F.replace(_text(x), F.lit("_"), F.lit(" "))
    return synonym(spaced(a), spaced(q))


REGISTRY = {f.__name__: f for f in (same_label, same_label_ci, edit_ratio, token_jaccard, token_containment, first_or_last_token, trigram_jaccard, initials_match, prefix_abbrev, soundex_match, synonym, token_order_distance, relation_synonym)}


def register(name: str, expr) -> None:
    """A user's own measure: a function of (label column, query text) that gives millionths."""
    REGISTRY[name] = expr


def combine(parts) -> Column:
    """Weighted sum of (weight, column) in millionths; weights should add up to one."""
    total = F.lit(0.0)
    for w, c in parts:
        total = total + F.lit(float(w)) * c
    return F.floor(total + 1e-6).cast("long")


def fit_weights(pairs: DataFrame, measures=tuple(REGISTRY), label: str = "label", query: str = "query", truth: str = "same", ridge: float = 1e-3) -> dict[str, float]:
    """Weights for `combine`, by measure, that add up to one: logistic regression, without negative weights, on pairs of a label and
    a query text marked 1 where they mean the same, else 0.

    Rows with a null in any of the three are left out; equal weights where nothing is left, all marks agree or no measure helps."""
    rows = pairs.where(F.col(label).isNotNull() & F.col(query).isNotNull() & F.col(truth).isNotNull())
    values = rows.select(F.col(truth).cast("double").alias("_y"), *((REGISTRY[m](F.col(label), F.col(query)) / ONE).alias(m) for m in measures))
    even = {m: 1 / len(measures) for m in measures}
    marks = values.agg(F.min("_y").alias("lo"), F.max("_y").alias("hi")).head()
    if marks["lo"] == marks["hi"]:  # both null where there are no rows
        return even
    x = VectorAssembler(inputCols=list(measures), outputCol="_x").transform(values)
    low = Matrices.dense(1, len(measures), [0.0] * len(measures))
    model = LogisticRegression(featuresCol="_x", labelCol="_y", regParam=ridge, standardization=False, lowerBoundsOnCoefficients=low).fit(x)
    total = float(sum(model.coefficients))
    return {m: float(w) / total for m, w in zip(measures, model.coefficients)} if total > 0 else even


def sql_text(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def edit_ratio_sql(a: str, q: str) -> str:
    n = f"greatest(length({a}), length({q}))"
    return f"coalesce((({n} - levenshtein(lower({a}), lower({q}))) * {ONE} // nullif({n}, 0))::BIGINT, 0::BIGINT)"
