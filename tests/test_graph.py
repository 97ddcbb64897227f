"""Searches against brute force on small graphs, worked values, and plan shapes."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from starloom.functions import similarity as sim
from starloom import registry
from starloom.model import ONE, QueryEdge, QueryGraph, QueryNode, SearchConfig, StarQuery, geometric_decay, table_decay
from starloom.operators import baselines, general, slot_lists, star
from starloom.operators.general import rank_join
from starloom.operators.scoring import neighbours
from starloom.plans import metrics, workloads as wl
from starloom.sources.graphs import GraphTables, build_commerce_graph

D = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def commerce(spark):
    return build_commerce_graph(spark, D)


def random_graph(spark, seed, n=12):
    rng = random.Random(seed)
    nodes = [(i, rng.choice("ab"), rng.choice(["ring", "rung", "song", None])) for i in range(n)]
    edges = {(min(a, b), max(a, b)) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(20)) if a != b}
    g = GraphTables(spark.createDataFrame(nodes, "node_id long, node_type string, label string"), spark.createDataFrame([(a, b, "r", 1.0) for a, b in edges], "src long, dst long, relation string, weight double"))
    return g, nodes, edges


def ratio(a, b):
    if a is None:
        return 0
    d = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        p, d[0] = d[0], i
        for j, y in enumerate(b, 1):
            p, d[j] = d[j], min(d[j] + 1, d[j - 1] + 1, p + (x != y))
    n = max(len(a), len(b))
    return (n - d[-1]) * ONE // n


def brute(nodes, edges, q, k, cfg):
    score = {n.name: {i: (cfg.wildcard_score if n.label is None else ratio(l, n.label)) for i, t, l in nodes if n.kind in (None, t) and (n.label is None or ratio(l, n.label) >= cfg.node_cutoff)} for n in q.nodes}
    dist = {i: {i: 0} for i, *_ in nodes}
    for i in dist:
        front = [i]
        while front:
            nxt = []
            for u in front:
                for a, b in edges:
                    for v, w in ((a, b), (b, a)):
                        if v == u and w not in dist[i]:
                            dist[i][w] = dist[i][u] + 1
                            nxt.append(w)
            front = nxt
    rows = []
    for ids in itertools.product(*(score[n] for n in q.names())):
        at = dict(zip(q.names(), ids))
        if cfg.injective and len(set(ids)) < len(ids):
            continue
        h = [dist[at[e.a]].get(at[e.b], 99) for e in q.edges]
        if all(1 <= x <= cfg.max_hops for x in h):
            rows.append((*ids, sum(score[n][at[n]] for n in q.names()) + sum(cfg.decay[x - 1] for x in h)))
    return sorted(rows, key=lambda r: (-r[-1], r[:-1]))[:k]


STAR = QueryGraph((QueryNode("p", None, "ring"), QueryNode("x", None, "rung"), QueryNode("y", None, "song")), (QueryEdge("p", "x"), QueryEdge("p", "y")))


@pytest.mark.parametrize("seed,hops,strategy", [(0, 1, "messages"), (1, 1, "messages"), (2, 2, "messages"), (3, 2, "traverse"), (4, 3, "messages")])
def test_star_is_exact(spark, seed, hops, strategy):
    g, nodes, edges = random_graph(spark, seed)
    cfg = SearchConfig(max_hops=hops, strategy=strategy, node_cutoff=200_000)
    got = [tuple(r)[:-1] for r in star.star_topk(g, StarQuery.from_graph(STAR), 5, cfg).orderBy("rn").collect()]
    assert got == brute(nodes, edges, STAR, 5, cfg)


@pytest.mark.parametrize("hops", [1, 2])
def test_messages_of_all_origins_are_listed(spark, monkeypatch, hops):
    n = 10_050
    nodes = [(0, "order", None), (1, "nation", "elsewhere"), *((10 + i, "part", "smal rin") for i in range(n))]
    edges = [(0, 1, "r", 1.0), *((0, 10 + i, "r", 1.0) for i in range(n))] if hops == 2 else [(0, 10 + i, "r", 1.0) for i in range(n)]
    g = GraphTables(spark.createDataFrame(nodes, "node_id long, node_type string, label string"), spark.createDataFrame(edges, "src long, dst long, relation string, weight double"))
    monkeypatch.setattr(registry, "build_commerce_graph", lambda s, d: g)
    if hops == 2:  # the parts hear of each other in the second round, which is not counted here
        monkeypatch.setattr(registry.bounded, "neighbours", lambda g, r: neighbours(g, r).where("nbr < 10"))
    got = registry.queries()[f"bounded_messages_round{hops}"](spark, "")
    assert got.where(f"node_id = {hops - 1} and hops = {hops}").count() == n


def test_general_methods_agree(spark):
    tri = QueryGraph(STAR.nodes, (*STAR.edges, QueryEdge("x", "y")))
    g, nodes, edges = random_graph(spark, 7)
    cfg = SearchConfig(node_cutoff=200_000)
    want = brute(nodes, edges, tri, 4, cfg)
    take = lambda df: [tuple(r)[:-1] for r in df.orderBy("rn").collect()]
    assert take(general.exact_topk(g, tri, 4, cfg)) == want
    assert take(baselines.threshold_scan(g, tri, 4, cfg)[0]) == want
    for fetch in ("one", "block", "bound"):
        assert take(general.topk_search(g, tri, 4, cfg, "size_balance", fetch=fetch)[0]) == want


def test_anchor(commerce):
    r = star.star_topk(commerce, StarQuery.from_graph(wl.FOUR_STAR), 20).orderBy("rn").collect()
    assert tuple(r[0]) == (6000000361, 3000000065, 5000000168, 4000000007, 6663888, 1) and r[19]["score"] == 6608332


def test_variable_leaf_is_read_off_the_adjacency(spark):
    g, nodes, edges = random_graph(spark, 3)
    q = QueryGraph((*STAR.nodes[:2], QueryNode("any", None, None)), (QueryEdge("p", "x"), QueryEdge("p", "any")))
    cfg = SearchConfig(node_cutoff=200_000)
    s = StarQuery.from_graph(q, "p")
    assert [tuple(r)[:-1] for r in star.star_topk(g, s, 5, cfg).orderBy("rn").collect()] == brute(nodes, edges, q, 5, cfg)
    alone = StarQuery.from_graph(QueryGraph((q.nodes[0], q.nodes[2]), q.edges[1:]), "p")
    plan = star.leaf_options(GraphTables(None, g.edges), alone, cfg, spark.createDataFrame([(1,)], "pivot long"))  # no node table is needed
    assert plan.columns == ["pivot", "slot", "leaf", "score"]


def test_scan_one_entry_at_a_time(spark):
    pair = QueryGraph(STAR.nodes[:2], STAR.edges[:1])
    g, nodes, edges = random_graph(spark, 7)
    cfg = SearchConfig(node_cutoff=200_000)
    rows, seen = baselines.threshold_scan(g, pair, 1, cfg, order="dfs")
    assert [tuple(r)[:-1] for r in rows.collect()] == brute(nodes, edges, pair, 1, cfg)
    assert seen["depth"] <= seen["rounds"] <= 2 * seen["depth"]
    with pytest.raises(ValueError):
        baselines.threshold_scan(g, pair, 1, cfg, order="best")


class Fixed:
    def __init__(self, rows):
        self.rows = rows

    def get(self, i):
        return self.rows[i] if i < len(self.rows) else None


def test_rank_join_depth_depends_on_the_split():
    a, b, u = [1000000, 900000, 850000, 400000], [900000, 850000, 800000, 300000], [1000000, 600000, 550000]
    depth = []
    for alpha in (0.0, 0.5, 0.9):
        one = sorted((({"a": i, "u": 10 + j}, x + int(alpha * y)) for i, x in enumerate(a) for j, y in enumerate(u)), key=lambda r: (-r[1], r[0]["u"], r[0]["a"]))
        two = sorted((({"b": 20 + i, "u": 10 + j}, x + y - int(alpha * y)) for i, x in enumerate(b) for j, y in enumerate(u)), key=lambda r: (-r[1], r[0]["u"], r[0]["b"]))
        rows, trace = rank_join([Fixed(one), Fixed(two)], ["a", "u", "b"], 4)
        assert [r[-1] for r in rows] == [2900000, 2850000, 2800000, 2800000]
        depth.append(trace.depth_total)
    assert depth[1] < depth[0] and depth[1] < depth[2]


def test_slot_pruning_and_lattice(spark):
    rows = [(1, 0, 10, 900_000), (1, 1, 20, 700_000), (1, 1, 21, 500_000), (1, 2, 30, 800_000), (1, 2, 31, 700_000), (1, 0, 11, 100_000), (1, 2, 32, 100_000)]
    options = spark.createDataFrame(rows, "pivot long, slot int, leaf long, score long")
    kept = {r["leaf"] for r in slot_lists.prune(options, 3, 3, "sum").collect()}
    assert kept == {10, 20, 30, 31, 21}
    pivots = spark.createDataFrame([(1, 0)], "pivot long, score long")
    lists = slot_lists.prune(options, 3, 3, "per_list")
    best = sorted((r["score"] for r in slot_lists.enumerate_best(pivots, lists, 3, 3, False).collect()), reverse=True)[:3]
    assert best == [2_400_000, 2_300_000, 2_200_000] == [r["score"] for r in slot_lists.lattice_topk(pivots, lists, 3, 3, False).collect()]


def test_decomposition_owns_every_edge_once():
    stats = general.Statistics({n: 10 for n in "order part supplier customer nation order2".split()}, {n: 900_000 for n in "order part supplier customer nation order2".split()}, {n: 400_000 for n in "order part supplier customer nation order2".split()}, 1e-3)
    for q in wl.GENERAL.values():
        for s in general.STRATEGIES:
            d = general.decompose(q, stats, s)
            assert sorted(e for own in d.stars for e in own) == list(range(len(q.edges)))
            assert d == general.decompose(q, stats, s)


def test_small_things():
    assert geometric_decay(0.8)[:3] == (1_000_000, 800_000, 640_000)
    with pytest.raises(ValueError):
        table_decay([0.5, 0.9])
    with pytest.raises(ValueError):
        StarQuery.from_graph(wl.GENERAL["triangle"])
    assert metrics.recall_at_k([(1,)], [(1,), (2,)]) == 0.5 and metrics.kendall_tau([1, 2, 3], [3, 2, 1]) == -1
    assert len(wl.star_templates()) == 50


def test_no_match_and_large_k(spark, commerce):
    q = QueryGraph((QueryNode("order", "order", "nothing like it at all"), QueryNode("part", "part", "smal ring")), (QueryEdge("order", "part", "order_part"),))
    assert star.star_topk(commerce, StarQuery.from_graph(q, "order"), 5).count() == 0
    assert star.star_topk(commerce, StarQuery.from_graph(wl.FOUR_STAR), 100_000).count() == 711


def test_plans(commerce):
    plan = star.select_pivots(star.pivot_candidates(commerce, StarQuery.from_graph(wl.FOUR_STAR), SearchConfig()), 5)._jdf.queryExecution().executedPlan().toString()
    assert "TakeOrderedAndProject" in plan and "CartesianProduct" not in plan


def test_fitted_weights(spark):
    rows = [("small ring", "smal ring", 1), ("large hook", "larg hook", 1), ("red bolt", "rd bolt", 1), ("small ring", "red bolt", 0), ("large hook", "small ring", 0), ("red bolt", "large hook", 0), (None, "x", 1), ("x", "x", None)]
    pairs = spark.createDataFrame(rows, "label string, query string, same int")
    got = sim.fit_weights(pairs, ("edit_ratio", "same_label"))
    assert abs(sum(got.values()) - 1) < 1e-9 and got["edit_ratio"] > 0.9  # no pair has equal labels, so that measure tells nothing
    score = pairs.where("same is not null and label is not null").select("same", sim.combine([(w, sim.REGISTRY[m](F.col("label"), F.col("query"))) for m, w in got.items()]).alias("s"))
    by = {r["same"]: (r["lo"], r["hi"]) for r in score.groupBy("same").agg(F.min("s").alias("lo"), F.max("s").alias("hi")).collect()}
    assert by[1][0] > by[0][1]
    for none in (pairs.limit(0), pairs.where("same = 1")):
        assert sim.fit_weights(none, ("edit_ratio", "same_label")) == {"edit_ratio": 0.5, "same_label": 0.5}


def test_damped_beliefs(spark):
    tri = QueryGraph(STAR.nodes, (*STAR.edges, QueryEdge("x", "y")))
    g, nodes, edges = random_graph(spark, 7)
    cfg = SearchConfig(node_cutoff=200_000)
    take = lambda df: [tuple(r)[:-1] for r in df.orderBy("rn").collect()]
    every = brute(nodes, edges, tri, 10_000, cfg)
    assert take(baselines.belief_topk(g, tri, 4, cfg, rounds=2, beam=10_000, damping=0.5)) == every[:4]  # a beam that cuts nothing
    assert set(take(baselines.belief_topk(g, tri, 4, cfg, rounds=2, damping=0.5))) <= set(every)
    with pytest.raises(ValueError):
        baselines.belief_topk(g, tri, 4, cfg, damping=1.0)


@pytest.mark.parametrize("seed", [11])
def test_edges_with_scores(spark, seed):
    g, nodes, edges = random_graph(spark, seed)
    names = ["made_by", "made_bye", "sold_at"]
    rows = [(a, b, names[(a + b) % 3], 1.0) for a, b in edges]
    g = GraphTables(g.nodes, spark.createDataFrame(rows, "src long, dst long, relation string, weight double"))
    score = {r: ratio(r, "made_by") for r in names}
    cfg = SearchConfig(node_cutoff=200_000, edge_cutoff=500_000)
    like = lambda a, b, d="both": QueryEdge(a, b, like="made_by", direction=d)
    star_q = QueryGraph(STAR.nodes, (like("p", "x"), like("y", "p", "out")))
    tri = QueryGraph(STAR.nodes, (*star_q.edges, like("x", "y")))
    own = {n.name: {i: ratio(l, n.label) for i, t, l in nodes if ratio(l, n.label) >= cfg.node_cutoff} for n in STAR.nodes}
    between = {}
    for a, b, r, _ in rows:
        if score[r] >= cfg.edge_cutoff:
            between[a, b] = max(between.get((a, b), 0), score[r])

    def best(q, k):
        out = []
        for ids in itertools.permutations(range(len(nodes)), 3):
            at = dict(zip(q.names(), ids))
            if not all(at[n] in own[n] for n in at):
                continue
            total = sum(own[n][at[n]] for n in at)
            for e in q.edges:
                ways = [between.get((at[e.a], at[e.b]))] if e.direction != "in" else []
                ways += [between.get((at[e.b], at[e.a]))] if e.direction != "out" else []
                ways = [w for w in ways if w is not None]
                if not ways:
                    break
                total += max(ways)
            else:
                out.append((*ids, total))
        return sorted(out, key=lambda r: (-r[-1], r[:-1]))[:k]

    take = lambda df: [tuple(r)[:-1] for r in df.orderBy("rn").collect()]
    assert take(star.star_topk(g, StarQuery.from_graph(star_q, "p"), 5, cfg)) == best(star_q, 5)
    assert take(baselines.alternating_star_topk(g, StarQuery.from_graph(star_q, "p"), 5, cfg, batch=2)[0]) == best(star_q, 5)
    for search in (lambda: general.topk_search(g, tri, 4, cfg, "max_degree")[0], lambda: baselines.threshold_scan(g, tri, 4, cfg)[0], lambda: baselines.threshold_scan(g, tri, 4, cfg, first=10, cache=False, growth=1)[0]):
        assert take(search()) == best(tri, 4)


def test_depths_in_closed_form(commerce):
    q = wl.GENERAL["triangle"]
    d = general.decompose(q, general.no_stats(q), "max_degree")
    alphas = (0.0, 0.5)
    rows = {(r["alpha"], r["star"]): r["depth"] for r in general.depths(commerce, q, d, (20,), alphas).collect()}
    for a in alphas:
        heads, lists = [], []
        for s in general.weighted_stars(q, d, a):
            lists.append(sorted((r["score"] for r in star.star_topk(commerce, s, 100_000).collect()), reverse=True))
        kth = general.exact_topk(commerce, q, 20).orderBy("rn").collect()[-1]["score"]
        heads = [x[0] for x in lists]
        assert [rows[a, i] for i in range(2)] == [min(len(x), sum(v >= kth - heads[1 - i] for v in x) + 1) for i, x in enumerate(lists)]


def test_wide_lists_are_not_sorted_whole(commerce):
    rows = baselines.top_entries(commerce.nodes.select("node_id"), 5, "node_id")
    plan = rows._jdf.queryExecution().executedPlan().toString()
    assert "TakeOrderedAndProject" in plan
