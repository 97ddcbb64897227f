"""General queries: the exact answer by joins, decomposition into stars, and the rank join of their ordered matches."""

from __future__ import annotations

import heapq
import itertools
import math
import random
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import QueryGraph, SearchConfig, StarQuery
from ..sources.graphs import GraphTables
from .scoring import candidates_sql, node_candidates, pairs_sql, scored_pairs, shares
from .star import leaf_options, pivot_candidates, star_topk


def connected_order(q: QueryGraph, start: str | None = None) -> list[str]:
    """Query nodes so that each one after the first touches an earlier one."""
    order = [start or q.names()[0]]
    while len(order) < len(q.nodes):
        nxt = next((n for n in q.names() if n not in order and any({n} < {e.a, e.b} and ({e.a, e.b} - {n}) & set(order) for e in q.edges)), None)
        if nxt is None:
            raise ValueError("the query is not connected")
        order.append(nxt)
    return order


def all_matches(g: GraphTables, q: QueryGraph, cfg: SearchConfig, seeds: DataFrame | None = None, start: str | None = None, only: dict[int, DataFrame] | None = None) -> DataFrame:
    """q_<name> of every node and score of all matches; seeds: node_id, score that the start node is restricted to; only: for some
    edges, by their number, the scored pairs that they are restricted to."""
    order = connected_order(q, start)
    c = seeds if seeds is not None else node_candidates(g, q.node(order[0]), cfg)
    out = c.select(F.col("node_id").alias(f"q_{order[0]}"), "score")
    done = {order[0]}
    for n in order[1:]:
        links = [(i, e) for i, e in enumerate(q.edges) if n in (e.a, e.b) and ({e.a, e.b} - {n}) <= done]
        links.sort(key=lambda x: x[0] not in (only or {}))  # restricted ones first
        c = node_candidates(g, q.node(n), cfg).select(F.col("node_id").alias(f"q_{n}"), F.col("score").alias("_s"))
        for k, (i, e) in enumerate(links):
            other = e.b if e.a == n else e.a
            if only and i in only:
                ends = (F.col("node_id").alias(f"q_{e.a}"), F.col("nbr").alias(f"q_{e.b}"))
                a = only[i].select(*ends, F.col("e").alias(f"_e{k}"))
            else:
                a = scored_pairs(g, e.seen_from(other), cfg).select(F.col("node_id").alias(f"q_{other}"), F.col("nbr").alias(f"q_{n}"), F.col("e").alias(f"_e{k}"))
            out = out.join(a.join(c, f"q_{n}"), f"q_{other}") if k == 0 else out.join(a, [f"q_{other}", f"q_{n}"])
        total = sum((F.col(f"_e{k}") for k in range(len(links))), F.col("score") + F.col("_s"))
        out = out.withColumn("score", total).drop("_s", *(f"_e{k}" for k in range(len(links))))
        if cfg.injective:
            for m in done:
                out = out.where(F.col(f"q_{n}") != F.col(f"q_{m}"))
        done.add(n)
    return out.select(*(f"q_{n}" for n in q.names()), "score")


def cut_top(rows: DataFrame, q: QueryGraph, k: int) -> DataFrame:
    names = [f"q_{n}" for n in q.names()]
    top = rows.orderBy(F.desc("score"), *names).limit(k)
    return top.select(*names, "score", F.row_number().over(Window.orderBy(F.desc("score"), *names)).cast("long").alias("rn"))  # over k rows


def exact_topk(g: GraphTables, q: QueryGraph, k: int, cfg: SearchConfig = SearchConfig()) -> DataFrame:
    """Join all query edges, sort, cut: the answer that the others are held against."""
    return cut_top(all_matches(g, q, cfg), q, k)


def exact_sql(q: QueryGraph, k: int, cfg: SearchConfig, graph_sql: str) -> str:
    names = q.names()
    ctes = [graph_sql, *(f"c_{n} AS ({candidates_sql(q.node(n), cfg)})" for n in names)]
    frm, where = [f"c_{n}" for n in names], []
    for i, e in enumerate(q.edges):
        ctes.append(f"e_{i} AS ({pairs_sql(e, cfg)})")
        frm.append(f"e_{i}")
        where += [f"e_{i}.node_id = c_{e.a}.node_id", f"e_{i}.nbr = c_{e.b}.node_id"]
    if cfg.injective:
        where += [f"c_{a}.node_id <> c_{b}.node_id" for a, b in itertools.combinations(names, 2)]
    picked = ", ".join(f"c_{n}.node_id AS q_{n}" for n in names)
    order = "score DESC, " + ", ".join(f"q_{n}" for n in names)
    score = " + ".join([*(f"c_{n}.score" for n in names), *(f"e_{i}.e" for i in range(len(q.edges)))])
    return "WITH " + ",\n".join(ctes) + f"\nSELECT *, row_number() OVER (ORDER BY {order})::BIGINT AS rn FROM (SELECT {picked}, ({score})::BIGINT AS score FROM {', '.join(frm)} WHERE {' AND '.join(where)} ORDER BY {order} LIMIT {k})"


# ---- decomposition ----

STRATEGIES = ("random_pivots", "max_degree", "size_balance", "peak_balance", "decay_balance")


@dataclass(frozen=True)
class Statistics:
    """Per query node: candidates, best and least sampled score; link: probability that two candidates are joined."""

    count: dict[str, int]
    best: dict[str, int]
    least: dict[str, int]
    link: float


def collect_stats(g: GraphTables, q: QueryGraph, cfg: SearchConfig, sample: int = 200, link: float | None = None) -> Statistics:
    """From at most `sample` nodes per query node, by a hash of the id; one row per query node reaches the driver.

    link: the probability that two candidates are joined; by default estimated from the relations of the query's edges, once a graph."""
    parts = []
    for n in q.nodes:
        kind = g.nodes.where(F.col("node_type") == n.kind) if n.kind else g.nodes
        some = kind.orderBy(F.xxhash64("node_id")).limit(sample)
        seen = node_candidates(GraphTables(some, g.edges), n, cfg)
        parts.append(seen.agg(F.count("*").alias("n"), F.max("score").alias("hi"), F.min("score").alias("lo")).select(F.lit(n.name).alias("name"), "n", "hi", "lo"))
    rows = {r["name"]: r for r in reduce(DataFrame.unionByName, parts).collect()}
    if "kinds" not in g.known:
        g.known["kinds"] = {r["node_type"]: r["n"] for r in g.nodes.groupBy("node_type").agg(F.count("*").alias("n")).collect()}
    count, best, least = {}, {}, {}
    for n in q.nodes:
        total = g.known["kinds"].get(n.kind, 0) if n.kind else sum(g.known["kinds"].values())
        r = rows[n.name]
        count[n.name] = max(1, round(r["n"] * total / max(1, min(sample, total))))
        best[n.name], least[n.name] = r["hi"] or 0, r["lo"] or 0
    return Statistics(count, best, least, link if link is not None else query_link_probability(g, q))


def query_link_probability(g: GraphTables, q: QueryGraph) -> float:
    """The mean over the query's edges of how likely two nodes at the ends of their relation are joined; over all relations for edges without one."""
    if "links" not in g.known:
        g.known["links"] = {r["relation"]: r["link_ppm"] / 1e6 for r in estimate_link_probability(g).collect()}
    known = g.known["links"]
    every = sum(known.values()) / max(1, len(known))
    return sum(known.get(e.relation, every) for e in q.edges) / max(1, len(q.edges))


def estimate_link_probability(g: GraphTables) -> DataFrame:
    """relation, pairs, link_ppm: joined pairs over pairs of distinct ends, in millionths."""
    e = g.edges.select("relation", "src", "dst").distinct()
    r = e.groupBy("relation").agg(F.count("*").alias("pairs"), F.count_distinct("src").alias("n_src"), F.count_distinct("dst").alias("n_dst"))
    return r.select("relation", "pairs", F.expr("(pairs * 1000000) div (n_src * n_dst)").alias("link_ppm"))


@dataclass(frozen=True)
class Decomposition:
    strategy: str
    pivots: tuple[str, ...]
    stars: tuple[tuple[int, ...], ...]  # edges of each star

    def queries(self, q: QueryGraph) -> list[StarQuery]:
        return [StarQuery.from_graph(QueryGraph(tuple(q.node(n) for n in q.names() if any(n in (q.edges[e].a, q.edges[e].b) for e in own)), tuple(q.edges[e] for e in own)), p) for p, own in zip(self.pivots, self.stars)]


def _nodes_of(q: QueryGraph, own) -> list[str]:
    return [n for n in q.names() if any(n in (q.edges[e].a, q.edges[e].b) for e in own)]


def star_features(q: QueryGraph, stats: Statistics, pivot: str, own) -> tuple[float, float, float]:
    """Size, peak and decay of a star: edges; the pivot's best score; fall of the score from the first to the last expected match."""
    nodes = _nodes_of(q, own)
    log_n = (len(nodes) - 1) * math.log(max(stats.link, 1e-12)) + sum(math.log(stats.count[n]) for n in nodes)
    expected = math.exp(min(60.0, max(0.0, log_n)))
    fall = sum(stats.best[n] - stats.least[n] for n in nodes)
    return float(len(own)), float(stats.best[pivot]), fall / expected


def decompose(q: QueryGraph, stats: Statistics, strategy: str = "decay_balance", lam: float = 1.0, seed: int = 42) -> Decomposition:
    """The fewest stars that own every edge once, and of those the best by the strategy; equal ones by name.

    Balanced strategies maximise the summed decay (decay_balance only) less lam times the summed distance of the stars' feature from its mean."""
    if strategy not in STRATEGIES:
        raise ValueError(strategy)
    names, n_edges = q.names(), len(q.edges)
    touches = {n: [i for i, e in enumerate(q.edges) if n in (e.a, e.b)] for n in names}
    if strategy in ("random_pivots", "max_degree"):
        rng, left, pivots, stars = random.Random(seed), set(range(n_edges)), [], []
        while left:
            free = sorted(n for n in names if set(touches[n]) & left)
            p = rng.choice(free) if strategy == "random_pivots" else max(free, key=lambda n: (len(set(touches[n]) & left), [-ord(c) for c in n]))
            own = tuple(sorted(set(touches[p]) & left))
            left -= set(own)
            pivots.append(p)
            stars.append(own)
        return Decomposition(strategy, tuple(pivots), tuple(stars))
    which = {"size_balance": 0, "peak_balance": 1, "decay_balance": 2}[strategy]
    for m in range(1, len(names) + 1):
        best = None
        for chosen in itertools.combinations(sorted(names), m):
            owners = [[p for p in chosen if i in touches[p]] for i in range(n_edges)]
            if not all(owners):
                continue
            for pick in itertools.product(*owners):
                stars = tuple(tuple(i for i in range(n_edges) if pick[i] == p) for p in chosen)
                if not all(stars):
                    continue
                f = [star_features(q, stats, p, own) for p, own in zip(chosen, stars)]
                v = [x[which] for x in f]
                value = (sum(x[2] for x in f) if strategy == "decay_balance" else 0.0) - lam * sum(abs(x - sum(v) / m) for x in v)
                key = (-value, chosen, pick)
                if best is None or key < best[0]:
                    best = (key, Decomposition(strategy, chosen, stars))
        if best:
            return best[1]
    raise ValueError("no decomposition")


# ---- rank join ----


class StarStream:
    """Matches of one star in falling order of its weighted score. The driver holds only the blocks that were asked for, at most `most` rows."""

    def __init__(self, g: GraphTables, star: StarQuery, cfg: SearchConfig, first: int = 1024, most: int = 200_000):
        self.g, self.star, self.cfg, self.size, self.most = g, star, cfg, first, most
        self.rows: list[tuple] = []
        self.ended = False
        self.jobs = 0

    def frame(self, n: int) -> DataFrame:
        return star_topk(self.g, self.star, n, self.cfg)

    def get(self, i: int):
        """The i-th row (from 0) as ({name: id}, score), or None past the end. Blocks double."""
        while i >= len(self.rows) and not self.ended:
            n = max(self.size, i + 1)
            names = self.star.names()
            self.rows = [({x: r[f"q_{x}"] for x in names}, r["score"]) for r in self.frame(n).orderBy("rn").collect()]
            self.ended = len(self.rows) < n
            self.size = min(self.most, n * 4)
            self.jobs += 1
            if n >= self.most and i >= len(self.rows):
                raise RuntimeError(f"a star's list is read beyond {self.most} rows: use block joins")
        return self.rows[i] if i < len(self.rows) else None


def weighted_stars(q: QueryGraph, d: Decomposition, alpha: float, bound: str = "alpha") -> list[StarQuery]:
    """Each star with its share of joint nodes' scores: the last star that has a node takes the rest, the ones before alpha of what is left.

    bound "plain": every node's score belongs to the first star that has it, whole."""
    stars = d.queries(q)
    where = {n: [i for i, s in enumerate(stars) if n in s.names()] for n in q.names()}
    out = []
    for i, s in enumerate(stars):
        w = []
        for n in s.names():
            at = where[n]
            if len(at) < 2:
                continue
            k = at.index(i)
            if bound == "plain":
                w.append((n, () if k == 0 else (0.0,)))
            else:
                rest = tuple(-alpha for _ in range(k))
                w.append((n, rest if i == at[-1] else (*rest, alpha)))
        out.append(replace(s, weights=tuple(w)))
    return out


@dataclass
class JoinTrace:
    depth: list[int] = field(default_factory=list)
    rounds: int = 0
    candidates: int = 0
    gap: list[int] = field(default_factory=list)

    @property
    def depth_total(self) -> int:
        return sum(self.depth)


def rank_join(lists, names: list[str], k: int, injective: bool = True) -> tuple[list[tuple], JoinTrace]:
    """The k best assembled matches of ordered lists, reading one row of each live list in turn.

    lists: objects with get(i) -> ({name: id}, score) or None. A list is retired when nothing unread in it can beat the k-th
    result: its last score plus the other lists' first scores. Ties of the k-th score are read through, so the answer is unique."""
    m = len(lists)
    pos, seen, trace = [0] * m, [[] for _ in range(m)], JoinTrace([0] * m)
    heads = [x.get(0) for x in lists]
    if any(h is None for h in heads):
        return [], trace
    index = [dict() for _ in range(m)]
    have: set[str] = set()
    joint = []
    for i in range(m):
        own = set(heads[i][0])
        joint.append(tuple(sorted(own & have)))
        have |= own
    live, results = set(range(m)), {}
    kth = lambda: sorted(((-s, ids) for ids, s in results.items()))[k - 1][0] if len(results) >= k else None

    def combine(i: int, row) -> None:
        """All results that the new row of list i completes, by lookups on shared nodes."""
        partial = [(dict(row[0]), row[1])]
        order = [i, *sorted((j for j in range(m) if j != i))]
        done = set(row[0])
        for j in order[1:]:
            shared = tuple(sorted(set(heads[j][0]) & done))
            table = index[j].setdefault(shared, {})
            if not table:
                for r in seen[j]:
                    table.setdefault(tuple(r[0][n] for n in shared), []).append(r)
            nxt = []
            for ids, s in partial:
                for r in table.get(tuple(ids[n] for n in shared), ()):
                    nxt.append((ids | r[0], s + r[1]))
            partial, done = nxt, done | set(heads[j][0])
            if not partial:
                return
        for ids, s in partial:
            trace.candidates += 1
            t = tuple(ids[n] for n in names)
            if not injective or len(set(t)) == len(t):
                results[t] = s

    while live:
        for i in sorted(live):
            row = lists[i].get(pos[i])
            if row is None:
                live.discard(i)
                continue
            pos[i] += 1
            trace.depth[i] = pos[i]
            seen[i].append(row)
            for shared, t in index[i].items():
                t.setdefault(tuple(row[0][n] for n in shared), []).append(row)
            combine(i, row)
            trace.rounds += 1
            theta = kth()
            if theta is not None:
                for j in list(live):
                    last = seen[j][-1][1] if seen[j] else heads[j][1]
                    ceiling = last + sum(heads[x][1] for x in range(m) if x != j)
                    if j == i:
                        trace.gap.append(ceiling + theta)
                    if ceiling < -theta:
                        live.discard(j)
        if any(lists[i].get(pos[i]) is None and not seen[i] for i in range(m)):
            break
    top = heapq.nsmallest(k, ((-s, ids) for ids, s in results.items()))
    return [(*ids, -s) for s, ids in top], trace


def topk_search(g: GraphTables, q: QueryGraph, k: int, cfg: SearchConfig = SearchConfig(), strategy: str = "decay_balance", alpha: float = 0.5, lam: float = 1.0, bound: str = "alpha", fetch: str = "bound", stats: Statistics | None = None) -> tuple[DataFrame, JoinTrace]:
    """Matches and trace of any connected query: a star is searched as it is, others are decomposed and their stars rank-joined.

    fetch "one" pulls row by row on the driver and counts exact depths; "block" joins blocks of growing size on the cluster; "bound" first finds k
    matches, then reads every star's list down to the score that the k-th of them leaves it, once."""
    spark = g.nodes.sparkSession
    if q.pivots_of_star():
        star = StarQuery.from_graph(q)
        names = [f"q_{n}" for n in q.names()]
        out = star_topk(g, star, k, cfg)
        return out.select(*names, "score", "rn"), JoinTrace([k])
    needs = strategy in ("peak_balance", "decay_balance")
    stats = stats or (collect_stats(g, q, cfg) if needs else no_stats(q))
    stars = weighted_stars(q, decompose(q, stats, strategy, lam), alpha, bound)
    if fetch == "one":
        rows, trace = rank_join([StarStream(g, s, cfg) for s in stars], q.names(), k, cfg.injective)
        kind = ", ".join(f"q_{n} long" for n in q.names()) + ", score long, rn long"
        return spark.createDataFrame([(*r, i + 1) for i, r in enumerate(rows)], kind), trace
    return (block_rank_join if fetch == "block" else bound_rank_join)(g, q, stars, k, cfg)


def no_stats(q: QueryGraph) -> Statistics:
    """For strategies that look at the query alone."""
    even = {n: 1 for n in q.names()}
    return Statistics(even, even, even, 1.0)


def star_bounds(g: GraphTables, star: StarQuery, cfg: SearchConfig) -> DataFrame:
    """pivot, score, m_0, m_1 ..., top: each pivot that has a candidate in every slot, its slots' best scores, and the sum that none of its matches exceeds."""
    slots = range(len(star.leaves))
    pivots = pivot_candidates(g, star, cfg)
    best = leaf_options(g, star, cfg, pivots, False).groupBy("pivot").agg(*(F.max(F.when(F.col("slot") == i, F.col("score"))).alias(f"m_{i}") for i in slots))
    for i in slots:
        best = best.where(F.col(f"m_{i}").isNotNull())
    return best.join(pivots, "pivot").select("pivot", "score", *(f"m_{i}" for i in slots), sum((F.col(f"m_{i}") for i in slots), F.col("score")).alias("top"))


def star_list(g: GraphTables, star: StarQuery, cfg: SearchConfig, bounds: DataFrame, least: int) -> DataFrame:
    """q_<name> of the star's nodes and score of all its matches of at least that score.

    A combination is dropped as soon as its pivot's best rest can't lift it there, options that can't reach it even beside the best of all other slots first."""
    slots = range(len(star.leaves))
    pivots = bounds.where(F.col("top") >= least)
    room = pivots.select("pivot", (F.col("top") - least).alias("room"), *(f"m_{i}" for i in slots))
    best = F.element_at(F.array(*(F.col(f"m_{i}") for i in slots)), F.col("slot") + 1)
    options = leaf_options(g, star, cfg, pivots).join(room, "pivot").where(F.col("score") >= best - F.col("room")).select("pivot", "slot", "leaf", "score")
    from .bounded import cut

    options = cut(options) if len(slots) > 1 else options
    out = pivots.select("pivot", "score", "top", *(f"m_{i}" for i in slots))
    for i in slots:
        x = options.where(F.col("slot") == i).select("pivot", F.col("leaf").alias(f"leaf_{i}"), F.col("score").alias("_s"))
        out = out.join(x, "pivot").withColumns({"score": F.col("score") + F.col("_s"), "top": F.col("top") - F.col(f"m_{i}") + F.col("_s")}).drop("_s").where(F.col("top") >= least)
        if cfg.injective:
            for c in ("pivot", *(f"leaf_{j}" for j in range(i))):
                out = out.where(F.col(c) != F.col(f"leaf_{i}"))
    return out.select(F.col("pivot").alias(f"q_{star.pivot.name}"), *(F.col(f"leaf_{i}").alias(f"q_{n.name}") for i, n in enumerate(star.leaves)), "score")


def bound_rank_join(g: GraphTables, q: QueryGraph, stars: list[StarQuery], k: int, cfg: SearchConfig, first: int | None = None) -> tuple[DataFrame, JoinTrace]:
    """Rank join by one bound: the pivots that promise most are completed to whole matches until there are k; the k-th of them, less what the other
    stars can add at most, is where each star's list may end. The lists down to there are joined on their joint nodes.

    The driver holds one bound a star and the k scores; everything else is joins and maxima. Exact, ties included."""
    from .bounded import cut

    bounds, trace = [cut(star_bounds(g, s, cfg)) for s in stars], JoinTrace([0] * len(stars))
    facts = reduce(DataFrame.unionByName, (b.agg(F.count("*").alias("n"), F.max("top").alias("hi")).withColumn("star", F.lit(i)) for i, b in enumerate(bounds))).collect()
    facts = {r["star"]: r for r in facts}
    heads = [facts[i]["hi"] for i in range(len(stars))]
    if any(h is None for h in heads):
        return cut_top(all_matches(g, q, cfg).limit(0), q, k), trace
    lead = min(range(len(stars)), key=lambda i: (facts[i]["n"], i))
    pivot, n = stars[lead].pivot, first or max(4 * k, 64)
    while True:
        trace.rounds += 1
        some = bounds[lead].orderBy(F.desc("top"), "pivot").limit(n).select(F.col("pivot").alias("node_id"))
        seeds = node_candidates(g, pivot, cfg).join(F.broadcast(some), "node_id", "left_semi") if n <= 1 << 20 else node_candidates(g, pivot, cfg).join(some, "node_id", "left_semi")
        found = all_matches(g, q, cfg, seeds, pivot.name)
        if n >= facts[lead]["n"]:  # all pivots: these are all matches
            return cut_top(found, q, k), trace
        scores = [r[0] for r in found.select("score").orderBy(F.desc("score")).limit(k).collect()]
        if len(scores) == k:
            break
        n *= 16
    least = [scores[-1] - sum(h for j, h in enumerate(heads) if j != i) for i in range(len(stars))]
    parts = [star_list(g, s, cfg, b, x) for s, b, x in zip(stars, bounds, least)]
    out = parts[0].withColumnRenamed("score", "_total")
    for p in parts[1:]:
        on = [c for c in p.columns if c in out.columns]
        out = out.join(p, on).withColumn("_total", F.col("_total") + F.col("score")).drop("score")
    out = out.withColumnRenamed("_total", "score").where(F.col("score") >= scores[-1])
    if cfg.injective:
        for a, b in itertools.combinations(q.names(), 2):
            out = out.where(F.col(f"q_{a}") != F.col(f"q_{b}"))
    return cut_top(out, q, k), trace


def block_rank_join(g: GraphTables, q: QueryGraph, stars: list[StarQuery], k: int, cfg: SearchConfig, first: int = 256) -> tuple[DataFrame, JoinTrace]:
    """Rank join in blocks: the n best of every star are joined on their joint nodes; n grows eightfold until every star's ceiling is
    under the k-th result or its list has ended. Blocks stay on the cluster; one row of bounds a star reaches the driver."""
    from .bounded import cut

    n, trace = first, JoinTrace([0] * len(stars))
    while True:
        parts = [cut(star_topk(g, s, n, cfg).drop("rn")) for s in stars]
        facts = [p.agg(F.count("*").alias("n"), F.max("score").alias("hi"), F.min("score").alias("lo")).head() for p in parts]
        out = parts[0].withColumnRenamed("score", "_total")
        for p in parts[1:]:
            on = [c for c in p.columns if c in out.columns]
            out = out.join(p, on).withColumn("_total", F.col("_total") + F.col("score")).drop("score")
        out = out.withColumnRenamed("_total", "score")
        if cfg.injective:
            for a, b in itertools.combinations(q.names(), 2):
                out = out.where(F.col(f"q_{a}") != F.col(f"q_{b}"))
        top = cut(cut_top(out, q, k))
        trace.rounds += 1
        trace.depth = [f["n"] for f in facts]
        kth = top.where(F.col("rn") == k).select("score").head()
        live = [i for i, f in enumerate(facts) if f["n"] == n and not (kth and f["lo"] + sum(x["hi"] for j, x in enumerate(facts) if j != i) < kth[0])]
        if not live or any(not f["n"] for f in facts):
            return top, trace
        n *= 8


def star_rank_join(g: GraphTables, q: QueryGraph, k: int, alpha: float, bound: str = "alpha", strategy: str = "max_degree", cfg: SearchConfig = SearchConfig(), **more):
    """Rank join under a given split of shared scores."""
    return topk_search(g, q, k, cfg, strategy, alpha, bound=bound, **more)


# ---- depths in closed form ----


def star_rows(g: GraphTables, star: StarQuery, joint: list[str], cfg: SearchConfig) -> DataFrame:
    """score and s_<name> (unweighted scores of the joint nodes) of all matches of a star without weights."""
    bare = replace(star, weights=())
    out = all_matches(g, bare.graph(), cfg, start=star.pivot.name)
    for n in joint:
        c = node_candidates(g, bare.graph().node(n), cfg).select(F.col("node_id").alias(f"q_{n}"), F.col("score").alias(f"s_{n}"))
        out = out.join(c, f"q_{n}")
    return out.select("score", *(f"s_{n}" for n in joint))


def depths(g: GraphTables, q: QueryGraph, d: Decomposition, ks: tuple[int, ...], alphas: tuple[float, ...], cfg: SearchConfig = SearchConfig()) -> DataFrame:
    """k, alpha, star, depth: how far each star's list has to be read under each split of the joint nodes' scores until no unread row can enter the k best:
    the rows that with the other lists' heads reach the k-th score, and the one after them that proves it.

    One pass over each star's matches for all splits and k; per star, split and k a head and a count reach the driver."""
    from .bounded import cut

    spark = g.nodes.sparkSession
    best = [r[0] for r in all_matches(g, q, cfg).select("score").orderBy(F.desc("score")).limit(max(ks)).collect()]
    theta = {k: best[k - 1] if len(best) >= k else 0 for k in ks}
    rows, weighted = [], []
    for i in range(len(d.stars)):
        parts = [dict(weighted_stars(q, d, a)[i].weights) for a in alphas]
        joint = sorted(parts[0])
        frame = cut(star_rows(g, d.queries(q)[i], joint, cfg))
        weighted.append((frame, [sum((shares(F.col(f"s_{n}"), w[n]) - F.col(f"s_{n}") for n in joint), F.col("score")) for w in parts]))
    heads = [frame.agg(F.count("*"), *(F.max(c) for c in cols)).head() for frame, cols in weighted]
    grid = [(k, j) for k in ks for j in range(len(alphas))]
    for i, (frame, cols) in enumerate(weighted):
        if any(not h[0] for h in heads):
            rows += [(k, float(alphas[j]), i, 0) for k, j in grid]
            continue
        least = [theta[k] - sum(h[j + 1] for x, h in enumerate(heads) if x != i) for k, j in grid]
        n = frame.agg(*(F.sum(F.when(cols[j] >= b, 1).otherwise(0)) for (_, j), b in zip(grid, least))).head()
        rows += [(k, float(alphas[j]), i, min(heads[i][0], x + 1)) for (k, j), x in zip(grid, n)]
    return spark.createDataFrame(rows, "k int, alpha double, star int, depth long")


def depths_sql(q: QueryGraph, d: Decomposition, k: int, alphas: tuple[float, ...], cfg: SearchConfig, graph_sql: str) -> str:
    """The same in SQL, from all matches of the query and of each star."""

    def share(x: str, w: tuple[float, ...]) -> str:
        for a in w:
            part = f"floor({abs(a)}::DOUBLE * {x} + 1e-9)::BIGINT"
            x = f"({part})" if math.copysign(1, a) > 0 else f"({x} - {part})"
        return x

    ctes, out = [graph_sql, f"k_best AS (SELECT score FROM ({exact_sql(q, k, cfg, graph_sql)}))"], []
    ctes.append(f"bar AS (SELECT CASE WHEN count(*) = {k} THEN min(score) ELSE 0 END AS bar FROM k_best)")
    for i, star in enumerate(d.queries(q)):
        sub, names = star.graph(), star.names()
        where = [f"e_{j}.node_id = c_{e.a}.node_id AND e_{j}.nbr = c_{e.b}.node_id" for j, e in enumerate(sub.edges)]
        where += [f"c_{a}.node_id <> c_{b}.node_id" for a, b in itertools.combinations(names, 2)] if cfg.injective else []
        frm = [f"({candidates_sql(sub.node(n), cfg)}) c_{n}" for n in names] + [f"({pairs_sql(e, cfg)}) e_{j}" for j, e in enumerate(sub.edges)]
        total = " + ".join([*(f"c_{n}.score" for n in names), *(f"e_{j}.e" for j in range(len(sub.edges)))])
        ws = [dict(weighted_stars(q, d, a)[i].weights) for a in alphas]
        cols = [" + ".join([total, *(f"({share(f'c_{n}.score', w[n])} - c_{n}.score)" for n in sorted(w))]) + f" AS w_{j}" for j, w in enumerate(ws)]
        ctes.append(f"star_{i} AS (SELECT {', '.join(cols)} FROM {', '.join(frm)} WHERE {' AND '.join(where)})")
        ctes.append(f"head_{i} AS (SELECT count(*) AS n, {', '.join(f'max(w_{j}) AS h_{j}' for j in range(len(alphas)))} FROM star_{i})")
    m = range(len(d.stars))
    for i in m:
        for j, a in enumerate(alphas):
            others = " - ".join(["(SELECT bar FROM bar)", *(f"(SELECT h_{j} FROM head_{x})" for x in m if x != i)])
            out.append(f"SELECT {k}::INT AS k, {a}::DOUBLE AS alpha, {i}::INT AS star, least((SELECT n FROM head_{i}), (SELECT count(*) FROM star_{i} WHERE w_{j} >= {others}) + 1)::BIGINT AS depth")
    return "WITH " + ",\n".join(ctes) + "\n" + " UNION ALL ".join(out)
