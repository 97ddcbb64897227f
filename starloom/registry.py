"""All queries of the graph engine by name, with their SQL."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .functions import similarity as sim
from .model import SearchConfig, StarQuery
from .operators import baselines, bounded, general, relational, scoring, slot_lists, star
from .plans import metrics, workloads as wl
from .sources.graphs import COMMERCE_SQL, build_activity_graph, build_commerce_graph, build_content_graph
from .streaming import events

CFG = SearchConfig()
LOOSE = CFG.with_(injective=False, pruning="sum")
S = StarQuery.from_graph
Q: dict = {}
SQL: dict[str, str] = {}


def key(name: str, f, sql: str | None = None) -> None:
    Q[name] = f
    if sql:
        SQL[name] = sql


def _star(name: str, q, k: int = 20, cfg: SearchConfig = CFG, oracle: SearchConfig | None = None, **more) -> None:
    key(name, lambda spark, d: star.star_topk(build_commerce_graph(spark, d), S(q), k, cfg, **more), star.star_sql(S(q), k, oracle or cfg, COMMERCE_SQL))


def _general(name: str, q, run, k: int = 20, cfg: SearchConfig = CFG, sql: bool = True) -> None:
    key(name, lambda spark, d: run(build_commerce_graph(spark, d), q, k, cfg), general.exact_sql(q, k, cfg, COMMERCE_SQL) if sql else None)


G = lambda body: f"WITH {COMMERCE_SQL}\n{body}"

# graph
key("kg_nodes_commerce", lambda s, d: build_commerce_graph(s, d).nodes.select("node_id", "node_type", "label"), G("SELECT node_id, node_type, label FROM nodes"))
key("kg_edges_commerce", lambda s, d: build_commerce_graph(s, d).edges.select("src", "dst", "relation"), G("SELECT src, dst, relation FROM edges"))
key("kg_degree", lambda s, d: build_commerce_graph(s, d).adj.groupBy("node_id").agg(F.count("*").alias("degree")), G("SELECT node_id, count(*)::BIGINT AS degree FROM adj GROUP BY node_id"))
key(
    "kg_relation_stats",
    lambda s, d: build_commerce_graph(s, d).edges.groupBy("relation").agg(F.count("*").alias("n"), F.count_distinct("src").alias("n_src"), F.count_distinct("dst").alias("n_dst"), F.min("src").alias("lo"), F.max("dst").alias("hi")),
    G("SELECT relation, count(*)::BIGINT AS n, count(DISTINCT src)::BIGINT AS n_src, count(DISTINCT dst)::BIGINT AS n_dst, min(src) AS lo, max(dst) AS hi FROM edges GROUP BY relation"),
)
key(
    "kg_content_edges", lambda s, d: build_content_graph(s, d).edges.select("src", "dst", "relation"),
    "SELECT DISTINCT 11000000000 + doc_id AS src, 12000000000 + dense_rank() OVER (ORDER BY source) AS dst, 'has_source' AS relation FROM documents WHERE source IS NOT NULL"
    " UNION ALL SELECT DISTINCT 11000000000 + doc_id, 13000000000 + dense_rank() OVER (ORDER BY lang), 'in_lang' FROM documents WHERE lang IS NOT NULL"
    " UNION ALL SELECT DISTINCT 15000000000 + page_id, 16000000000 + dense_rank() OVER (ORDER BY regexp_extract(url, '://([^/?#]*)', 1)), 'on_host' FROM pages WHERE url IS NOT NULL"
    " UNION ALL SELECT DISTINCT 22000000000 + vec_id, 23000000000 + dense_rank() OVER (ORDER BY label), 'labelled' FROM embeddings WHERE label IS NOT NULL"
    " UNION ALL SELECT DISTINCT 18000000000 + conv_id, 19000000000 + dense_rank() OVER (ORDER BY role), 'spoken_by' FROM conversations WHERE role IS NOT NULL",
)
key("kg_activity_edges", lambda s, d: build_activity_graph(s, d).edges.select("src", "dst", F.col("weight").cast("long").alias("n")), "SELECT 20000000000 + user_id AS src, 21000000000 + dense_rank() OVER (ORDER BY event_type) AS dst, count(*)::BIGINT AS n FROM events WHERE event_type IS NOT NULL GROUP BY user_id, event_type")

# similarity families
part = lambda f: lambda s, d: relational.t(s, d, "part").select("p_partkey", f(F.col("p_name")).alias("score"))
TOK = "list_distinct(regexp_split_to_array(lower(p_name), '[^a-z0-9]+'))"
GRAM = "list_distinct(list_transform(range(1, length(p_name) - 1), lambda i: substr(lower(p_name), i, 3)))"
key("sim_edit", part(lambda c: sim.edit_ratio(c, "smal ring")), f"SELECT p_partkey, {sim.edit_ratio_sql('p_name', sim.sql_text('smal ring'))} AS score FROM part")
key("sim_token", part(lambda c: sim.token_jaccard(c, "small ring")), f"SELECT p_partkey, (len(list_intersect({TOK}, ['small', 'ring'])) * 1000000 // len(list_distinct(list_concat({TOK}, ['small', 'ring']))))::BIGINT AS score FROM part")
key("sim_trigram", part(lambda c: sim.trigram_jaccard(c, "small ring")), f"SELECT p_partkey, (len(list_intersect({GRAM}, g)) * 1000000 // len(list_distinct(list_concat({GRAM}, g))))::BIGINT AS score FROM part, (SELECT list_distinct(list_transform(range(1, 9), lambda i: substr('small ring', i, 3))) AS g)")
key("sim_acronym", part(lambda c: sim.initials_match(c, "s.r.")), "SELECT p_partkey, (CASE WHEN array_to_string(list_transform(string_split(lower(p_name), ' '), lambda w: w[1]), '') = 'sr' THEN 1000000 ELSE 0 END)::BIGINT AS score FROM part")
key("sim_abbreviation", part(lambda c: sim.prefix_abbrev(c, "sma.")), "SELECT p_partkey, (CASE WHEN starts_with(lower(p_name), 'sma') THEN 3000000 // length(p_name) ELSE 0 END)::BIGINT AS score FROM part")
key("sim_synonym", part(lambda c: sim.synonym(c, "big ring")), "SELECT p_partkey, (CASE WHEN lower(p_name) IN ('large ring', 'big ring') THEN 1000000 ELSE 0 END)::BIGINT AS score FROM part")
key("sim_token_order", part(lambda c: sim.token_order_distance(c, "ring small")), "SELECT p_partkey, ((CASE WHEN split_part(lower(p_name), ' ', 1) = 'ring' THEN 1 ELSE 0 END + CASE WHEN split_part(lower(p_name), ' ', 2) = 'small' THEN 1 ELSE 0 END) * 1000000 // greatest(2, len(string_split(p_name, ' '))))::BIGINT AS score FROM part")
key("sim_first_or_last", part(lambda c: sim.first_or_last_token(c, "ring")), "SELECT p_partkey, (CASE WHEN string_split(lower(p_name), ' ')[1] = 'ring' OR string_split(lower(p_name), ' ')[-1] = 'ring' THEN 1000000 ELSE 0 END)::BIGINT AS score FROM part")
key("sim_same_label", part(lambda c: sim.same_label_ci(c, "SMALL ring")), "SELECT p_partkey, (CASE WHEN lower(p_name) = 'small ring' THEN 1000000 ELSE 0 END)::BIGINT AS score FROM part")
key("sim_soundex", part(lambda c: sim.soundex_match(c, "smal ring")))
key("sim_numeric", lambda s, d: relational.t(s, d, "part").select("p_partkey", sim.numeric_closeness(F.col("p_size").cast("double"), 20.0, 16.0).alias("score")), "SELECT p_partkey, floor(greatest(0.0, 1 - abs(p_size::DOUBLE - 20.0) / 16.0) * 1000000)::BIGINT AS score FROM part")
key("sim_unit", lambda s, d: relational.t(s, d, "part").select("p_partkey", sim.unit_closeness(F.col("p_size").cast("double"), 40.0, 2.5, 64.0).alias("score")), "SELECT p_partkey, floor(greatest(0.0, 1 - abs(p_size::DOUBLE * 2.5 - 40.0) / 64.0) * 1000000)::BIGINT AS score FROM part")
key("sim_date", lambda s, d: relational.t(s, d, "orders").select("o_orderkey", sim.date_closeness(F.col("o_orderdate"), "1995-06-17", 365).alias("score")), "SELECT o_orderkey, (greatest(0, 365 - abs(date_diff('day', o_orderdate::DATE, DATE '1995-06-17'))) * 1000000 // 365)::BIGINT AS score FROM orders")
key(
    "sim_rarity",
    lambda s, d: relational.t(s, d, "part").groupBy("p_name").agg(F.count("*").alias("n")).select("p_name", F.floor(F.lit(1_000_000) / F.col("n")).cast("long").alias("score")),
    "SELECT p_name, (1000000 // count(*))::BIGINT AS score FROM part GROUP BY p_name",
)


def sim_fitted_weights(s, d):
    """Weights of the measures learned from part names: a name without its third letter is the same, that of each of the next three names is not."""
    names = relational.t(s, d, "part").select(F.col("p_name").alias("label")).distinct()
    names = names.withColumn("at", F.row_number().over(Window.orderBy("label")))  # as many rows as there are distinct names
    noisy = names.select("at", F.concat(F.substring("label", 1, 2), F.expr("substring(label, 4)")).alias("query"))
    pairs = names.withColumn("step", F.explode(F.sequence(F.lit(0), F.lit(3)))).select("label", (F.col("at") + F.col("step")).alias("at"), (F.col("step") == 0).cast("int").alias("same"))
    got = sim.fit_weights(pairs.join(noisy, "at"), ("edit_ratio", "token_jaccard", "trigram_jaccard", "same_label"))
    return s.createDataFrame([(m, round(w, 6)) for m, w in got.items()], "measure string, weight double")


key("sim_fitted_weights", sim_fitted_weights)
key("sim_vector", lambda s, d: (lambda e: e.select("vec_id", F.round(sim.cosine_embedding(F.col("embedding"), F.array(*(F.lit(float(i % 3 - 1)) for i in range(64)))), 6).alias("cosine")))(relational.t(s, d, "embeddings")))
SQL["sim_vector"] = "SELECT vec_id, round(list_dot_product(v, u) / sqrt(list_dot_product(v, v) * list_dot_product(u, u)), 6) AS cosine FROM (SELECT vec_id, embedding::DOUBLE[] AS v, list_transform(range(64), lambda i: (i % 3 - 1)::DOUBLE) AS u FROM embeddings)"
key(
    "sim_combined", part(lambda c: sim.combine([(0.5, sim.edit_ratio(c, "smal ring")), (0.5, sim.token_jaccard(c, "small ring"))])),
    f"SELECT a.p_partkey, floor(0.5::DOUBLE * a.score + 0.5::DOUBLE * b.score + 1e-6)::BIGINT AS score FROM ({SQL['sim_edit']}) a JOIN ({SQL['sim_token']}) b USING (p_partkey)",
)
_KINDS = sorted({*sim.TYPE_PARENT, *sim.TYPE_PARENT.values()})
_case = lambda f: "CASE node_type " + " ".join(f"WHEN '{t}' THEN {f(t)}" for t in _KINDS) + " ELSE 0 END"
key(
    "sim_type", lambda s, d: build_commerce_graph(s, d).nodes.select("node_id", sim.same_type(F.col("node_type"), "customer").alias("same"), sim.type_ancestor(F.col("node_type"), "party").alias("below"), sim.ontology_distance(F.col("node_type"), "supplier").alias("near")),
    G(f"SELECT node_id, (CASE WHEN node_type = 'customer' THEN 1000000 ELSE 0 END)::BIGINT AS same, (CASE WHEN node_type IN ('customer', 'supplier', 'party') THEN 1000000 ELSE 0 END)::BIGINT AS below, ({_case(lambda t: max(0, 4 - sim.type_steps(t, 'supplier')) * 250000)})::BIGINT AS near FROM nodes"),
)


def sim_degree(s, d):
    """Each node's degree as a share of the largest."""
    n = build_commerce_graph(s, d).adj.groupBy("node_id").agg(F.count("*").alias("n"))
    return n.crossJoin(F.broadcast(n.agg(F.max("n").alias("largest")))).select("node_id", sim.degree_prior(F.col("n"), F.col("largest")).alias("score"))  # one row


key("sim_degree", sim_degree, G("SELECT node_id, (n * 1000000 // max(n) OVER ())::BIGINT AS score FROM (SELECT node_id, count(*) AS n FROM adj GROUP BY node_id)"))
key(
    "sim_relation", lambda s, d: build_commerce_graph(s, d).edges.select("relation").distinct().select("relation", sim.edit_ratio(F.col("relation"), "order_suply").alias("score"), sim.relation_synonym(F.col("relation"), "order supp").alias("same")),
    G(f"SELECT DISTINCT relation, {sim.edit_ratio_sql('relation', sim.sql_text('order_suply'))} AS score, (CASE WHEN relation = 'order_supp' THEN 1000000 ELSE 0 END)::BIGINT AS same FROM edges"),
)

# candidates
key("cand_nodes", lambda s, d: scoring.all_candidates(build_commerce_graph(s, d), wl.FOUR_STAR, CFG), G(" UNION ALL ".join(f"SELECT {i} AS slot, node_id, score FROM ({scoring.candidates_sql(n, CFG)})" for i, n in enumerate(wl.FOUR_STAR.nodes))))
key("cand_wildcard", lambda s, d: scoring.node_candidates(build_commerce_graph(s, d), wl.ANY_ORDER, CFG), G(scoring.candidates_sql(wl.ANY_ORDER, CFG)))
key("cand_edges", lambda s, d: scoring.edge_candidates(build_commerce_graph(s, d), wl.SIZES[2], CFG), G(f"SELECT 0 AS slot, e.node_id AS a, e.nbr AS b, 1000000::BIGINT AS score FROM adj e JOIN ({scoring.candidates_sql(wl.PART, CFG)}) p ON p.node_id = e.node_id JOIN ({scoring.candidates_sql(wl.SUPPLIER, CFG)}) s ON s.node_id = e.nbr WHERE e.relation = 'part_supp'"))
key("cutoff_filter", lambda s, d: scoring.node_candidates(build_commerce_graph(s, d), wl.PART, CFG.with_(node_cutoff=700_000)), G(scoring.candidates_sql(wl.PART, CFG.with_(node_cutoff=700_000))))

# star search
_OPT = lambda i, n, r: f"""SELECT a.node_id AS "pivot", {i} AS slot, a.nbr AS leaf, c.score + 1000000 AS s FROM adj a JOIN ({scoring.candidates_sql(n, CFG)}) c ON c.node_id = a.nbr JOIN ({scoring.candidates_sql(wl.ORDER, CFG)}) p ON p.node_id = a.node_id WHERE a.relation = '{r}'"""
_FOUR = S(wl.FOUR_STAR)
_ALL = " UNION ALL ".join(_OPT(i, n, r) for i, (n, r) in enumerate(zip(_FOUR.leaves, _FOUR.relations)))
_BEST = f'''SELECT "pivot", slot, leaf, s, row_number() OVER (PARTITION BY "pivot", slot ORDER BY s DESC, leaf) AS l FROM ({_ALL})'''
_TOP1 = f'''SELECT "pivot", (p.score + sum(s))::BIGINT AS score, max(CASE WHEN slot = 0 THEN leaf END) AS leaf_0, max(CASE WHEN slot = 1 THEN leaf END) AS leaf_1, max(CASE WHEN slot = 2 THEN leaf END) AS leaf_2 FROM ({_BEST}) b JOIN ({scoring.candidates_sql(wl.ORDER, CFG)}) p ON p.node_id = b."pivot" WHERE l = 1 GROUP BY "pivot", p.score HAVING count(*) = 3'''
key("star_top1", lambda s, d: star.star_top1(build_commerce_graph(s, d), _FOUR, CFG), G(_TOP1))


def star_pivots(s, d):
    g = build_commerce_graph(s, d)
    p = star.pivot_candidates(g, _FOUR, CFG)
    return star.select_pivots(star.best_per_pivot(p, star.leaf_options(g, _FOUR, CFG, p), _FOUR, CFG), 20)


key("star_pivots", star_pivots, G(f'SELECT "pivot" FROM ({_TOP1}) ORDER BY score DESC, "pivot" LIMIT 20'))


def star_slot_prune(s, d):
    g = build_commerce_graph(s, d)
    p = star.pivot_candidates(g, _FOUR, CFG)
    return slot_lists.prune(star.leaf_options(g, _FOUR, CFG, p), 5, 3, "injective").select("pivot", F.col("slot").cast("int").alias("slot"), "leaf", F.col("l").cast("long").alias("l"))


key("star_slot_prune", star_slot_prune, G(f'SELECT "pivot", slot, leaf, l FROM ({_BEST}) WHERE l <= 7'))
for k in (1, 20, 100):
    _star(f"star_topk_k{k}", wl.FOUR_STAR, k)
_star("star_topk_noninjective", wl.SIZES[5], 20, LOOSE)
_star("star_topk_per_list", wl.SIZES[3], 20, CFG.with_(injective=False, pruning="per_list"))
_star("star_heap_lattice", wl.SIZES[5], 20, lattice="heap")
for n, q in wl.SIZES.items():
    _star(f"star_size_{n}", q)


key("star_push", lambda s, d: star.pushed_best(build_commerce_graph(s, d), _FOUR, CFG), G(f'SELECT "pivot", score FROM ({_TOP1})'))

_star("star_push_topk", wl.FOUR_STAR, access="push")
_star("star_rescan", wl.FOUR_STAR, 5, CFG.with_(pruning="rescan"))

# edge similarity, cut-off and direction
ROUGH = CFG.with_(edge_cutoff=500_000)
_star("edge_star", wl.LIKE_STAR, 20, ROUGH)
_star("edge_cutoff_star", wl.LIKE_STAR, 20, CFG.with_(edge_cutoff=650_000))
_star("edge_direction_star", wl.OUTWARD)
_general("edge_exact_star", wl.LIKE_STAR, general.exact_topk, cfg=ROUGH)
_general("edge_belief_star", wl.LIKE_STAR, baselines.belief_topk, cfg=ROUGH.with_(injective=False))
_general("edge_scan_star", wl.LIKE_STAR, lambda g, q, k, cfg: baselines.threshold_scan(g, q, k, cfg)[0], cfg=ROUGH)
_general("edge_scan_triangle", wl.LIKE_TRIANGLE, lambda g, q, k, cfg: baselines.threshold_scan(g, q, k, cfg)[0], cfg=ROUGH)
_general("edge_rj_triangle", wl.LIKE_TRIANGLE, lambda g, q, k, cfg: general.topk_search(g, q, k, cfg, "max_degree")[0], cfg=ROUGH)
key("edge_alternating_star", lambda s, d: baselines.alternating_star_topk(build_commerce_graph(s, d), S(wl.LIKE_STAR), 20, ROUGH)[0], star.star_sql(S(wl.LIKE_STAR), 20, ROUGH, COMMERCE_SQL))
key("edge_candidates_like", lambda s, d: scoring.edge_candidates(build_commerce_graph(s, d), wl.LIKE_TRIANGLE, ROUGH), G(" UNION ALL ".join(
    f"SELECT {i} AS slot, e.node_id AS a, e.nbr AS b, e.e::BIGINT AS score FROM ({scoring.pairs_sql(e, ROUGH)}) e JOIN ({scoring.candidates_sql(wl.LIKE_TRIANGLE.node(e.a), ROUGH)}) x ON x.node_id = e.node_id JOIN ({scoring.candidates_sql(wl.LIKE_TRIANGLE.node(e.b), ROUGH)}) y ON y.node_id = e.nbr" for i, e in enumerate(wl.LIKE_TRIANGLE.edges))))

# bounded search
_star("bounded_d1", wl.DIRECT, 20, CFG.with_(node_cutoff=wl.BOUNDED_CUTOFF))
for h in (2, 3):
    _star(f"bounded_d{h}", wl.BOUNDED, 20, CFG.with_(node_cutoff=wl.BOUNDED_CUTOFF, max_hops=h))
B2 = CFG.with_(node_cutoff=wl.BOUNDED_CUTOFF, max_hops=2)
_star("bounded_traverse_d2", wl.BOUNDED, 20, B2.with_(strategy="traverse"))
_star("bounded_potential_d3", wl.BOUNDED, 20, B2.with_(max_hops=3, prune="potential"))
_star("bounded_backups_d2", wl.BOUNDED, 20, B2.with_(backups=3))
_star("bounded_noninjective_d2", wl.BOUNDED, 20, B2.with_(injective=False, pruning="injective"))


def _messages(h):
    return lambda s, d: bounded.rounds(build_commerce_graph(s, d), S(wl.BOUNDED), B2, h, every=True).select(F.col("at").alias("node_id"), F.col("slot").cast("int").alias("slot"), "origin", "hops")


for h in (1, 2):
    c = [f"SELECT {i} AS slot, node_id FROM ({scoring.candidates_sql(n, B2)})" for i, n in enumerate(S(wl.BOUNDED).leaves)]
    hops = "".join(f", m{i} AS (SELECT DISTINCT p.nbr AS node_id, m.slot, m.origin FROM m{i - 1} m JOIN pair p ON p.node_id = m.node_id)" for i in range(1, h + 1))
    every = " UNION ALL ".join(f"SELECT node_id, slot, origin, {i} AS hops FROM m{i}" for i in range(h + 1))
    key(f"bounded_messages_round{h}", _messages(h), G(f", pair AS (SELECT DISTINCT node_id, nbr FROM adj), m0 AS (SELECT node_id, slot, node_id AS origin FROM ({' UNION ALL '.join(c)})){hops} SELECT node_id, slot, origin, min(hops)::INT AS hops FROM ({every}) GROUP BY node_id, slot, origin").replace("\n, pair", ", pair"))
key("alternating_star", lambda s, d: baselines.alternating_star_topk(build_commerce_graph(s, d), _FOUR, 20)[0], star.star_sql(_FOUR, 20, CFG, COMMERCE_SQL))

# rank join
for name in wl.GENERAL:
    _general(f"rj_{name}", wl.GENERAL[name], lambda g, q, k, cfg: general.topk_search(g, q, k, cfg)[0])
    _general(f"exact_{name}", wl.GENERAL[name], general.exact_topk)
for x in general.STRATEGIES:
    for name in ("triangle", "q56"):
        _general(f"rj_{x}_{name}", wl.GENERAL[name], lambda g, q, k, cfg, x=x: general.topk_search(g, q, k, cfg, x)[0])
_general("rj_block_triangle", wl.GENERAL["triangle"], lambda g, q, k, cfg: general.topk_search(g, q, k, cfg, "max_degree", fetch="block")[0])
_general("rj_plain_bound", wl.GENERAL["triangle"], lambda g, q, k, cfg: general.topk_search(g, q, k, cfg, "max_degree", bound="plain")[0])
_general("rj_one_fetch", wl.GENERAL["triangle"], lambda g, q, k, cfg: general.topk_search(g, q, k, cfg, "size_balance", fetch="one")[0])


def rj_depth_by_alpha(s, d):
    g, q = build_commerce_graph(s, d), wl.GENERAL["triangle"]
    rows = []
    for a in (0.1, 0.5, 0.9):
        _, trace = general.topk_search(g, q, 20, CFG, "max_degree", a, fetch="one")
        rows.append((a, trace.depth_total, *trace.depth[:2]))
    return s.createDataFrame(rows, "alpha double, depth_total int, depth_1 int, depth_2 int")


key("rj_depth_by_alpha", rj_depth_by_alpha)


def _decomposed(strategy):
    def run(s, d):
        g, rows = build_commerce_graph(s, d), []
        for name, q in wl.GENERAL.items():
            x = general.decompose(q, general.collect_stats(g, q, CFG), strategy)
            rows += [(name, i, p, len(own)) for i, (p, own) in enumerate(zip(x.pivots, x.stars))]
        return s.createDataFrame(rows, "query_id string, star int, pivot string, edges int")

    return run


for x in general.STRATEGIES:
    key(f"decompose_{x}", _decomposed(x))
key("link_probability", lambda s, d: general.estimate_link_probability(build_commerce_graph(s, d)), G("SELECT relation, count(*)::BIGINT AS pairs, (count(*) * 1000000 // (count(DISTINCT src) * count(DISTINCT dst)))::BIGINT AS link_ppm FROM edges GROUP BY relation"))

# baselines
_general("threshold_scan_star", wl.FOUR_STAR, lambda g, q, k, cfg: baselines.threshold_scan(g, q, k, cfg)[0])
_general("threshold_scan_triangle", wl.GENERAL["triangle"], lambda g, q, k, cfg: baselines.threshold_scan(g, q, k, cfg)[0])
_general("belief_star", wl.FOUR_STAR, baselines.belief_topk, cfg=CFG.with_(injective=False))
_general("belief_triangle", wl.GENERAL["triangle"], baselines.belief_topk, sql=False)
_general("belief_triangle_damped", wl.GENERAL["triangle"], lambda g, q, k, cfg: baselines.belief_topk(g, q, k, cfg, damping=0.5), sql=False)
_general("exact_star", wl.FOUR_STAR, general.exact_topk)
key("closure_nations", lambda s, d: (lambda g: bounded.walked(g, g.nodes.where("node_type = 'region'").select(F.col("node_id").alias("pivot")), 2))(build_commerce_graph(s, d)), G("SELECT n.dst AS pivot, n.src AS at, 1 AS hops FROM edges n WHERE n.relation = 'in_region' UNION ALL SELECT n.dst, e.src, 2 FROM edges n JOIN edges e ON e.dst = n.src AND e.relation IN ('cust_nation', 'supp_nation') WHERE n.relation = 'in_region'").replace(" AS at,", ' AS "at",').replace("AS pivot", 'AS "pivot"'))


key("closure_index_d1", lambda s, d: baselines.closure_index(build_commerce_graph(s, d), 1).withColumnsRenamed({"pivot": "a", "at": "b"}), G("SELECT DISTINCT node_id AS a, nbr AS b, 1 AS hops FROM adj WHERE node_id <> nbr"))


# measures
def list_items(s, d):
    """slot, pivots, kept, most: what slot pruning keeps for k = 5; most is at most k + s - 1."""
    per = star_slot_prune(s, d).groupBy("slot", "pivot").agg(F.count("*").alias("n"))
    return per.groupBy("slot").agg(F.count("*").alias("pivots"), F.sum("n").alias("kept"), F.max("n").alias("most"))


key("measure_list_items", list_items, G(f'SELECT slot, count(*)::BIGINT AS pivots, sum(n)::BIGINT AS kept, max(n)::BIGINT AS most FROM (SELECT slot, "pivot", count(*) AS n FROM ({_BEST}) WHERE l <= 7 GROUP BY ALL) GROUP BY slot'))
key("measure_messages_held", lambda s, d: bounded.messages_held(bounded.rounds(build_commerce_graph(s, d), S(wl.BOUNDED), B2, 2)))


def speedup_report(s, d):
    """Times of the star search, its two baselines and the exact join over the same query, as speed-ups over the threshold scan."""
    g = build_commerce_graph(s, d)
    runs = [wl.run_workload(g, {"star4": wl.FOUR_STAR}, m, 20) for m in ("star", "push", "threshold", "belief", "exact")]
    return wl.speedups(reduce(DataFrame.unionByName, runs), "threshold")


def growth_report(s, d):
    """How the star search's and the threshold scan's times grow with k."""
    g = build_commerce_graph(s, d)
    runs = [wl.run_workload(g, {"star4": wl.FOUR_STAR}, m, k) for m in ("star", "threshold") for k in (1, 100)]
    return wl.growth(reduce(DataFrame.unionByName, runs), "k")


key("speedup_report", speedup_report)
key("growth_report", growth_report)


def recall_report(s, d):
    g = build_commerce_graph(s, d)
    rows = []
    for name, q in (("star", wl.FOUR_STAR), ("triangle", wl.GENERAL["triangle"])):
        names = [f"q_{n}" for n in q.names()]
        take = lambda df: (lambda r: ([tuple(x[c] for c in names) for x in r], [x["score"] for x in r]))(df.orderBy("rn").collect())
        best, best_scores = take(general.exact_topk(g, q, 20))
        for method in ("threshold", "belief", "rank_join"):
            ids, scores = take(wl.METHODS[method](g, q, 20, CFG)[0])
            rows.append((name, method, metrics.recall_at_k(ids, best), metrics.precision_at_k(ids, best), metrics.score_ratio(scores, best_scores), metrics.first_rank_error(scores, best_scores), metrics.kendall_tau(ids, best)))
    return s.createDataFrame(rows, "query_id string, method string, recall double, precision double, score_ratio double, first_error int, tau double")


def _summary(grid):
    return grid.groupBy("strategy", "k", "alpha").agg(F.sum("depth").alias("total"), F.avg("depth").alias("mean"), F.stddev_pop("depth").alias("deviation"))


def depth_report(s, d):
    """Depths of row-by-row rank joins of the triangle, by strategy."""
    g, rows = build_commerce_graph(s, d), []
    for strategy in general.STRATEGIES:
        _, trace = general.topk_search(g, wl.GENERAL["triangle"], 20, CFG, strategy, 0.5, fetch="one")
        x = metrics.depth_summary([trace.depth])
        rows.append((strategy, x["total"], float(x["mean"]), float(x["deviation"])))
    return s.createDataFrame(rows, "strategy string, total long, mean double, deviation double")


key("recall_report", recall_report)
key("depth_report", depth_report)


# workloads
def _runs(*runs):
    """(name of query, query, method, k, cfg) of each run, as one report of results (not of times)."""

    def run(s, d):
        g, out = build_commerce_graph(s, d), None
        for name, q, method, k, cfg in runs:
            x = wl.run_workload(g, {name: q}, method, k, cfg).select("query_id", "method", "k", "d", "rows", "best", "kth")
            out = x if out is None else out.unionByName(x)
        return out

    return run


def _runs_sql(*runs):
    parts = []
    for name, q, method, k, cfg in runs:
        body = star.star_sql(S(q), k, cfg, COMMERCE_SQL) if q.pivots_of_star() else general.exact_sql(q, k, cfg, COMMERCE_SQL)
        parts.append(f"SELECT '{name}' AS query_id, '{method}' AS method, {k}::INT AS k, {cfg.max_hops}::INT AS d, count(*)::INT AS rows, max(score) AS best, min(score) AS kth FROM ({body})")
    return " UNION ALL ".join(parts)


D = {h: CFG.with_(node_cutoff=wl.BOUNDED_CUTOFF, max_hops=h) for h in (1, 2, 3)}
W = {
    "w1_vary_d": [("direct", wl.DIRECT, m, 20, D[1]) for m in ("star", "threshold", "alternating")] + [("bounded", wl.BOUNDED, m, 20, D[h]) for h in (2, 3) for m in ("star", "traverse")],
    "w2_vary_k": [("bounded", wl.BOUNDED, "star", k, D[2]) for k in (1, 5, 10, 20, 50, 100)],
    "w2_vary_k_direct": [("star4", wl.FOUR_STAR, m, k, CFG) for m in ("star", "threshold") for k in (1, 20, 100)],
    "w3_star_size": [(f"size{n}", q, m, 20, D[2]) for n, q in wl.BOUNDED_SIZES.items() if n < 5 for m in ("star", "traverse")[: 2 if n < 4 else 1]],
    "w3_star_size_direct": [(f"size{n}", q, m, 20, CFG) for n, q in wl.SIZES.items() for m in ("star", "threshold")[: 2 if n < 5 else 1]],  # the scan lists every match of what it reads, and from five nodes on there are too many
    "w4_complex": [(n, wl.GENERAL[n], m, k, CFG) for n in ("triangle", "q55") for k in (1, 20) for m in ("rank_join", "threshold")],
    "w7_query_size": [(n, q, "rank_join", 20, CFG) for n, q in wl.GENERAL.items()],
}
for name, runs in W.items():  # a query for each run, so that none holds up the others
    for x in runs:
        key(f"{name}_{x[0]}_{x[2]}_k{x[3]}_d{x[4].max_hops}", _runs(x), _runs_sql(x))


def w1_belief(s, d):
    """The belief baseline on the same star: nodes may repeat, edges are direct."""
    return wl.run_workload(build_commerce_graph(s, d), {"direct": wl.DIRECT}, "belief", 20, D[1].with_(injective=False)).select("query_id", "rows", "best", "kth")


key("w1_belief", w1_belief, f"SELECT 'direct' AS query_id, count(*)::INT AS rows, max(score) AS best, min(score) AS kth FROM ({general.exact_sql(wl.DIRECT, 20, D[1].with_(injective=False), COMMERCE_SQL)})")
ALPHAS = tuple(i / 10 for i in range(1, 10))


def _depths_sql(queries, strategies, ks, alphas):
    parts = []
    for name, q in queries.items():
        for x in strategies:
            d = general.decompose(q, general.no_stats(q), x)
            parts += [f"SELECT '{name}' AS query_id, '{x}' AS strategy, k, alpha, star, depth FROM ({general.depths_sql(q, d, k, alphas, CFG, COMMERCE_SQL)})" for k in ks]
    return " UNION ALL ".join(parts)


_grid = lambda queries, strategies, ks, alphas: lambda s, d: wl.depth_grid(build_commerce_graph(s, d), queries, strategies, ks, alphas)
_TRI, _Q44 = {"triangle": wl.GENERAL["triangle"]}, {"q44": wl.GENERAL["q44"]}
key("w5_vary_alpha", _grid(_Q44, general.STRATEGIES, (100,), ALPHAS))
key("w5_vary_alpha_fixed", _grid(_Q44, ("max_degree",), (100,), ALPHAS), _depths_sql(_Q44, ("max_degree",), (100,), ALPHAS))
key("w6_strategies_k", _grid(_Q44, general.STRATEGIES, (10, 20, 50, 100), (0.5,)))
key("w6_strategies_k_fixed", _grid(_TRI, ("max_degree",), (10, 100), (0.5,)), _depths_sql(_TRI, ("max_degree",), (10, 100), (0.5,)))
key("w8_depth_deviation", lambda s, d: _summary(wl.depth_grid(build_commerce_graph(s, d), {n: wl.GENERAL[n] for n in ("triangle", "q44")}, general.STRATEGIES)))
key("w9_tuning", lambda s, d: wl.tune_parameters(build_commerce_graph(s, d), _TRI | _Q44, 10))


def _scale(hops):
    """One of four nested graphs, grown breadth-first (0: all of it): the bounded star search and the rank join on it."""

    def run(s, d):
        from .sources.graphs import grow_subgraph

        g = build_commerce_graph(s, d)
        sub = grow_subgraph(g, hops) if hops else g
        a = star.star_topk(sub, S(wl.BOUNDED), 20, D[2]).agg(F.count("*").alias("n"), F.max("score").alias("best")).head()
        b = general.topk_search(sub, wl.GENERAL["triangle"], 20, CFG, "max_degree")[0].agg(F.count("*").alias("n"), F.max("score").alias("best")).head()
        return s.createDataFrame([(hops, sub.edges.count(), a["n"], a["best"], b["n"], b["best"])], "hops int, edges long, star_rows long, star_best long, join_rows long, join_best long")

    return run


for h in (2, 3, 4, 0):
    key(f"w10_scale_{h or 'all'}", _scale(h))


def w12_content(s, d):
    a = star.star_topk(build_content_graph(s, d), S(wl.DOC_STAR), 20, CFG).select(F.lit("documents").alias("graph"), F.col("q_document").alias("pivot"), "score")
    b = star.star_topk(build_activity_graph(s, d), S(wl.USER_STAR), 20, CFG).select(F.lit("activity").alias("graph"), F.col("q_user").alias("pivot"), "score")
    c = star.star_topk(build_content_graph(s, d), S(wl.PAGE_STAR), 20, CFG).select(F.lit("pages").alias("graph"), F.col("q_page").alias("pivot"), "score")
    return a.unionByName(b).unionByName(c)


_star("w11_two_hop_edge", wl.BOUNDED, 10, B2)
key("w12_content", w12_content)


def w13_sampling(s, d):
    """Candidates, best and least score of each query node by a sample of 200 and in full, and the link probability of the query."""
    g, q = build_commerce_graph(s, d), wl.GENERAL["q56"]
    some, rows = general.collect_stats(g, q, CFG), []
    full = general.collect_stats(g, q, CFG, sample=1 << 30, link=some.link)
    for n in q.names():
        rows.append((n, some.count[n], full.count[n], some.best[n], full.best[n], some.least[n], full.least[n], round(some.link, 9)))
    return s.createDataFrame(rows, "node string, estimated long, counted long, best long, true_best long, least long, true_least long, link double")


key("w13_sampling", w13_sampling)


def workload_templates(s, d):
    """The star templates and their instances with the commonest labels."""
    labels = wl.commonest_labels(build_commerce_graph(s, d))
    rows = []
    for i, x in enumerate(wl.star_templates()):
        q = wl.instantiate(x, labels)
        rows.append((i, x.nodes[0].kind, len(x.nodes), len(x.edges), sum(n.label is None for n in q.nodes), ";".join(e.relation or "" for e in q.edges)))
    return s.createDataFrame(rows, "template_id int, pivot string, nodes int, edges int, variables int, relations string")


key("workload_templates", workload_templates)


def template_runs(s, d, n: int = 5):
    """The first star templates with commonest labels, searched by both star forms and by the exact join: whether they agree, and the scores."""
    g, rows = build_commerce_graph(s, d), []
    labels = wl.commonest_labels(g)
    for i, x in enumerate(wl.star_templates()[:n]):
        q = wl.instantiate(x, labels)
        take = lambda m, q=q: [tuple(r[f"q_{c}"] for c in q.names()) + (r["score"],) for r in wl.METHODS[m](g, q, 20, CFG)[0].orderBy("rn").collect()]  # noqa: E731  20 rows
        a, b, c = take("star"), take("push"), take("exact")
        rows.append((i, len(a), a[0][-1] if a else None, a == c, b == c))
    return s.createDataFrame(rows, "template_id int, rows int, best long, star_exact boolean, push_exact boolean")


key("template_runs", template_runs)
for name, f in relational.OPS.items():
    key(name, f, relational.SQL.get(name))
for name, f in events.OPS.items():
    key(name, f, events.SQL.get(name))


def queries() -> dict:
    return dict(Q)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
