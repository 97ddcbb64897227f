"""Operators against brute force, round trips and edge cases."""

import itertools
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from starloom.llm import chat, decontaminate, language_id, packing, pii, sharding, simhash, toxicity, url_filter, vector_dedup
from starloom.llm.common import components, perhaps_in

KIND = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [(1, None, None, None, None), (2, "", "en", "s", 0), (3, "one two", "en", "s", 7), (3, "one two", "en", "s", 7), (None, "a b c d", "de", "s", 7), (5, "x y z w " * 3000, "en", "s", 24000), (6, "!!! 123", "en", None, 7)]


def docs(spark, rows=ODD):
    return spark.createDataFrame(rows, KIND).withColumn("score", F.lit("clash")).withColumn("node", F.lit(1))


def luhn(d):
    return sum(int(c) if i % 2 == 0 else (int(c) * 2 - 9 if int(c) > 4 else int(c) * 2) for i, c in enumerate(reversed(d))) % 10 == 0


def base_spans(text):
    forms = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    out = []
    for k, form in forms.items():
        for m in re.finditer(form, text or ""):
            x, d = m.group(), re.sub("[^0-9]", "", m.group())
            ok = {"email": True, "ip": k == "ip" and all(int(p) <= 255 for p in x.split(".")), "card": 16 <= len(d) <= 19 and luhn(d or "1"), "phone": 8 <= len(d) <= 15}[k]
            if ok:
                out.append(f"{k}:{m.start()}:{m.end()}")
    return ",".join(out)


def test_personal_data(spark):
    texts = ["a@b.c_d@e.f x@y.z.", "1.2.3.4.5.6.7.8 256.1.1.1 0255.001.0.1 00000000000000000001.2.3.4", "\u00014111 1111 1111 1111\u0001 4111-1111-1111-1111 4111 1111 1111 1112", "+1 (523) 555-1055, (523) 555-1055 or +1--2 +49.30.1234567", None, "", "\U0001f600 joe@x.com joe (at) mail [dot] com", "1" * 3000, "+12345678901234567890 +1 2 3 4 5 6 7 8", *(f"some words +1 (5{i % 10}3) 555-10{i % 10}5 or so u{i}@mail.com" for i in range(200))]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    spotted = pii.spot(df)
    model = pii.fit(spotted)
    got = {r[0]: (r[1], r[2]) for r in pii.choose(spotted, model).select("row.doc_id", pii.digest("base"), pii.digest("spans")).collect()}
    for i, t in enumerate(texts):
        assert got[i][0] == base_spans(t)
        assert set(filter(None, got[i][0].split(","))) <= set(got[i][1].split(","))
    assert "phone:19:33" in got[3][1] and "email:12:35" in got[6][1]  # look-alikes are added
    clean = {r["doc_id"]: r["text"] for r in pii.redact(df, model).collect()}
    assert clean[6] == "\U0001f600 [EMAIL] [EMAIL]" and clean[4] is None and clean[5] == ""
    assert pii.redact(docs(spark)).count() == len(ODD)
    assert pii.redact(docs(spark, [])).count() == 0


def test_query_counts_every_kind(spark, tmp_path):
    texts = ["a@b.co c@d.org 10.0.0.1 +1 (523) 555-1055", "4111111111111111 and 4111 1111 1111 1111 +49 30 1234567 +49 30 7654321", None, "", "1.2.3.4 5.6.7.8 9.9.9.9", *(f"user{i}@mail.com or 4111-1111-1111-1111, a 4111111111111111 b, a 4111111111111113 b" for i in range(40))]
    texts += [f'so token = "{zlib.crc32(str(i).encode()):08x}{i:04d}abcdef0123456789" end' for i in range(40)] + ["see 0f3a9c77b1d2e4f60918273645abcdef here", "a 4111111111111111 4111111111111112 b", "x" * 50]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    rows = {r["doc_id"]: r for r in pii.op1_personal_data(spark, str(tmp_path)).collect()}
    import hashlib

    for i, t in enumerate(texts):
        want = base_spans(t)
        assert [rows[i][f"n_{k}"] for k in pii.BASE] == [want.count(k) for k in pii.BASE]
        assert rows[i]["base_sha256"] == hashlib.sha256(want.encode()).hexdigest()
        assert set(filter(None, want.split(","))) <= set(rows[i]["spans"].split(","))
    added = [rows[i]["spans"] for i in range(len(texts))]
    assert added[-3] == "secret:4:36" and added[-2] == "card:2:18" and added[-1] == "" and sum("secret" in x for x in added) == 41


def test_candidates_beside_base_spans_without_one(spark):
    learn = [f"some words +1 (5{i % 10}3) 555-10{i % 10}5 or so u{i}@mail.com" for i in range(200)]
    texts = ["or so u12 [at] mail [dot] com", "words +14155550123 or so u12 [at] mail [dot] com", "words +14155550123 words (523) 555-1035", "host 1.2.3.4.5.6.7.8 or so u12 [at] mail [dot] com"]
    df = spark.createDataFrame(list(enumerate(texts + learn)), "doc_id long, text string")
    spotted = pii.spot(df)
    model = pii.fit(spotted.where("row.doc_id > 3"))
    got = {r[0]: r[1] for r in pii.choose(spotted, model).where("row.doc_id < 4").select("row.doc_id", pii.digest("spans")).collect()}
    assert got[0] == "email:6:29" and got[1] == "email:25:48,phone:6:18" and got[2] == "phone:6:18,phone:25:39"
    assert got[3] == "email:27:50,ip:5:12,ip:13:20"
    clean = {r["doc_id"]: r["text"] for r in pii.redact(df, model).where("doc_id < 4").collect()}
    assert clean[1] == "words [PHONE] or so [EMAIL]" and clean[2] == "words [PHONE] words [PHONE]"


def test_language_id(spark):
    rows = [(i, t * 8, l, "s", 1) for i, (t, l) in enumerate([("the house and the garden ", "en"), ("der hund und die katze ", "de")] * 4)]
    p = language_id.profiles(docs(spark, rows))
    out = {r["doc_id"]: r for r in language_id.predict(docs(spark, [*rows, (90, None, None, None, 0), (91, "12 !", None, None, 0), (92, "und der garten", None, None, 0)]), p).collect()}
    assert all(out[i]["lang_pred"] == rows[i][2] for i in range(8)) and out[92]["lang_pred"] == "de"
    assert out[90]["lang_pred"] == out[91]["lang_pred"] == "und" and all(0 <= r["score"] <= 1 for r in out.values())
    g, n = language_id.gram_counts(["ab", "b"] * 5, chunk=3)
    from collections import Counter

    want = Counter(w[i : i + k] for w in [" ab ", " b "] * 5 for k in (1, 2, 3) for i in range(len(w) - k + 1) if w[i : i + k] != " ")
    unpack = lambda x: "".join(chr((x >> (21 * k)) & 0x1FFFFF) for k in range(3) if x >> (21 * k))
    assert {unpack(int(x)): int(c) for x, c in zip(g, n)} == dict(want)
    assert language_id.predict(docs(spark, []), language_id.profiles(docs(spark, []))).count() == 0


def test_url_rules_and_templates(spark):
    urls = ["http://A.com/x", "https://example.com/en/1", "https://www.example.com/en/1?q", "http://b.net/es/2", "http://b.net/de/2", None, "nourl", "http://xcom/", "http://a.com"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    out = {r["page_id"]: r for r in url_filter.judge(pages, spark.createDataFrame([], "doc_id long, good int")).collect()}
    assert [out[i]["rule"] for i in range(9)] == ["com/", "example.com/en/", "www.example.com/en/", "net/es/", None, None, None, None, None]
    assert out[0]["host"] == "a.com" and out[2]["path"] == "/en/1" and out[5]["host"] == "" and out[3]["verdict"] == "block"
    many = [(i, f"http://h.org/{'bad' if i % 2 else 'ok'}/{i}") for i in range(200)]
    good = spark.createDataFrame([(i, 1 - i % 2) for i in range(200)], "doc_id long, good int")
    got = url_filter.judge(spark.createDataFrame(many, "page_id long, url string"), good).collect()
    assert all(r["verdict"] == ("block" if r["page_id"] % 2 else "allow") for r in got)


def test_url_tree_against_sql(spark, tmp_path):
    import duckdb

    rng = np.random.default_rng(2)
    urls, labels = [], []
    for i in range(3000):
        section = int(rng.integers(0, 45)) if rng.random() < 0.6 else 3 + i // 4 % 2
        name = f"sec{chr(97 + section % 26)}{chr(97 + section // 26)}"
        deep = "/".join(["a", "b", "c", "d", ("spam" if i % 8 == 1 else "good")])
        path = [f"{name}/x{i}y", f"mix/{deep}/{i}", f"t{'abcdefgh'[i % 8]}/{'pq'[i % 2]}/{i}", f"name{i}x/{i}"][i % 4]
        urls.append((i, f"http://h{i % 3}.org/{path}" if i % 4 else f"http://h{i % 3}.org/{name}/{i}"))
        bad = (i % 4 == 0 and section in (3, 4)) or (i % 4 == 1 and i % 8 == 1) or (i % 4 == 2 and i % 3 == 0)
        labels.append((i, 0 if bad and rng.random() < 0.95 else 1, 0))
    urls += [(None, None), (1, "http://h0.org/sec3/5"), (1, "http://h0.org/sec3/5"), (5000, "nourl"), (5001, "http://h0.org/" + "deep/" * 9 + "x")]
    spark.createDataFrame(urls, "page_id long, url string").withColumn("host", F.lit("clash")).write.parquet(str(tmp_path / "pages.parquet"))
    spark.createDataFrame(labels[: 2000], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    got = url_filter.op3_url_verdicts(spark, str(tmp_path))
    con = duckdb.connect()
    for t in ("pages", "labels"):
        con.execute(f"create view {t} as select * from '{tmp_path}/{t}.parquet/*.parquet'")
    want = con.execute(f"select {', '.join(got.columns)} from ({url_filter.SQL['op3_url_verdicts']})").fetchall()
    rows = sorted(map(str, (tuple(r) for r in got.collect())))
    assert rows == sorted(map(str, want)) and len(rows) == len(urls)
    blocked = {r[2] for r in want if r[4] == "block"}
    assert any("/secda/" in p for p in blocked) and any(p.startswith("/mix/a/b/c/d/") for p in blocked)  # one section of many, one branch below the fourth segment
    assert not any("/secfa/" in p for p in blocked) and sum(r[4] == "block" for r in want) < 1500
    none = spark.createDataFrame([], "page_id long, url string")
    assert url_filter.judge(none, spark.createDataFrame([], "doc_id long, good int")).count() == 0


def test_cells_come_nearest_first():
    rng = np.random.default_rng(6)
    for _ in range(20):
        one, other = rng.integers(0, 9, 7).astype(float), rng.integers(0, 9, 5).astype(float)
        got = list(vector_dedup.nearest_cells(one, other, 9.0))
        far = [one[i] + other[j] for i, j in got]
        assert far == sorted(far) and sorted(got) == [(i, j) for i in range(7) for j in range(5) if one[i] + other[j] <= 9]


@pytest.mark.parametrize("search", [{}, {"cell_size": 4, "block": 8}, {"cell_size": 2, "target_recall": 1}])
def test_embedding_links(spark, search):
    rng = np.random.default_rng(1)
    base = rng.normal(size=(40, 16))
    x = np.concatenate([base, base[:20] + rng.normal(size=(20, 16)) * 0.05, np.repeat(base[:1], 30, 0)]).astype(np.float32)
    rows = [(i, [float(v) for v in x[i]], i % 2 if i < 40 else (i - 40) % 2 if i < 60 else 0) for i in range(len(x))]
    rows += [(200, None, 0), (201, [0.0] * 16, 0), (202, [float("nan")] * 16, 0), (203, [1.0] * 16, None), (204, [], 1), (205, [1.0, 2.0], 0), (206, [2.0, 4.0], 0)]
    out = {r["vec_id"]: r for r in vector_dedup.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").withColumns({"h1": F.lit("clash"), "node": F.lit(1)}), **search).collect()}
    ok = [r for r in rows if r[1] and r[2] is not None and np.isfinite(r[1]).all() and any(r[1])]
    links = {i: set() for i, *_ in rows}
    for (a, u, la), (b, v, lb) in itertools.combinations(ok, 2):
        if la == lb and len(u) == len(v) and np.dot(u, v) / np.sqrt(np.dot(u, u) * np.dot(v, v)) >= 0.93:
            links[a].add(b), links[b].add(a)
    assert {i: out[i]["n_links"] for i in links} == {i: len(s) for i, s in links.items()}
    for i in links:
        seen, todo = {i}, [i]
        while todo:
            for j in links[todo.pop()] - seen:
                seen.add(j), todo.append(j)
        assert out[i]["component_id"] == min(seen) and out[i]["kept"] == (i == min(seen))


def test_embeddings_that_repeat(spark):
    kind = "vec_id long, embedding array<float>, label int"
    assert vector_dedup.near_duplicates(spark.createDataFrame([], kind)).count() == 0
    rows = [(1, [1.0, 0.0], 0), (1, [1.0, 0.0], 0), (2, [1.0, 0.1], 0), (None, [0.0, 1.0], 0), (4, [0.0, 1.0], 1)]
    got = sorted((str(r["vec_id"]), r["n_links"], r["component_id"]) for r in vector_dedup.near_duplicates(spark.createDataFrame(rows, kind)).collect())
    assert got == [("1", 2, 1), ("1", 2, 1), ("2", 2, 1), ("4", 0, 4), ("None", 0, None)]


@pytest.mark.parametrize("block", [4, 512])
def test_simhash_classes(spark, block):
    rng = np.random.default_rng(3)
    centres = rng.integers(0, 1 << 63, 60, dtype=np.int64)
    fp = {int(c) for c in centres}
    for c in centres[:20]:
        v = int(c)
        for _ in range(4):
            v ^= 1 << int(rng.integers(0, 63))
            fp.add(v)
    fp = sorted(fp)
    prints = spark.createDataFrame([(i, [v]) for i, v in enumerate(fp)], "doc_id long, fp array<long>")
    out = {r["doc_id"]: r["component_id"] for r in simhash.classes(prints, within=2, block=block, wide=block).collect()}
    root = list(range(len(fp)))
    for _ in fp:
        for i, j in itertools.combinations(range(len(fp)), 2):
            if bin(fp[i] ^ fp[j]).count("1") <= 2:
                root[i] = root[j] = min(root[i], root[j])
        if len(fp) > 400:
            break
    assert out == {i: r for i, r in enumerate(root)}


def test_fingerprint_and_stage(spark):
    assert simhash.fingerprint([], 3) == [0]
    import xxhash

    assert simhash.fingerprint([b"a", b"b"], 3) == [xxhash.xxh64_intdigest(b"a b", 42)]
    out = simhash.first_of_each(docs(spark))
    assert sorted(str(r["doc_id"]) for r in out.collect()) == ["1", "3", "5", "6", "None"] and set(out.columns) >= {"doc_id", "text", "lang"}
    assert simhash.first_of_each(docs(spark, [])).count() == 0


def brute_links(sets, least=0.8):
    """Smallest index reachable over pairs whose sets are alike."""
    root = list(range(len(sets)))
    for i, j in itertools.combinations(range(len(sets)), 2):
        if sets[i] and 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]):
            x, y = root[i], root[j]
            root = [min(x, y) if r in (x, y) else r for r in root]
    return root


def test_alike_sets():
    rng = np.random.default_rng(4)
    for cross in (False, True):
        base = [rng.integers(0, 500, 40) for _ in range(6)]
        sets = []
        for k in range(60):
            x = base[k % 6].copy()
            x[rng.integers(0, 40, int(rng.integers(0, 8)))] = rng.integers(0, 500)
            sets.append(np.unique(x))
        sets += [np.zeros(0, np.int64), np.zeros(0, np.int64)]
        parts = [(np.arange(62), None)] if not cross else [(np.array([*range(0, 62, 2)]), None), (np.array([*range(1, 62, 2)]), None), (np.arange(62), np.arange(62) % 2)]
        root = list(range(62))
        for who, side in parts:
            for u, v in zip(*simhash.alike(who, side, [sets[i] for i in who], 0.8)):
                x, y = root[u], root[v]
                root = [min(x, y) if r in (x, y) else r for r in root]
        assert root == brute_links([set(x.tolist()) for x in sets])


def near_texts(seed, groups=40):
    rng = np.random.default_rng(seed)
    texts = []
    for _ in range(groups):
        base = [f"w{x}" for x in rng.integers(0, 400, int(rng.integers(6, 300)))]
        for edits in (0, 0, 1, 2, 4, 9, 25):
            t = list(base)
            for at in rng.integers(0, len(t), edits):
                t[at] = f"e{rng.integers(0, 999)}"
            texts.append(" ".join(t))
    return texts


def test_stage_against_exact_similarity(spark):
    texts = near_texts(8)
    frame = docs(spark, [(i, t, "en", "s", 1) for i, t in enumerate(texts)])
    kept = {r["doc_id"] for r in simhash.first_of_each(frame).collect()}
    root = brute_links([{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for w in (t.split() for t in texts)])
    want = {i for i, r in enumerate(root) if i == r}
    assert want <= kept and len(kept - want) <= 0.02 * len(texts)  # nothing goes without an exact link; the search may miss a few


def test_stage_is_a_function_of_its_rows(spark):
    rows = [(i, t, "en", "s", 1) for i, t in enumerate(near_texts(9, 12))]
    rng, out = np.random.default_rng(2), []
    before = spark.conf.get("spark.sql.shuffle.partitions")
    for n, search in ((4, {}), (12, {"parts": 4}), (37, {"parts": 5, "block": 3, "wide": 4}), (11, {"parts": 6, "block": 2, "wide": 3, "most": 2})):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        frame = spark.createDataFrame([rows[i] for i in rng.permutation(len(rows))], KIND).repartition(n)
        out.append({r["doc_id"] for r in simhash.first_of_each(frame, **search).collect()})
        links = spark.createDataFrame([(i, 0) for i in range(len(rows))], "node long, component long")  # one class, in many blocks
        again = {tuple(sorted(r)) for r in components(simhash.confirmed(frame, links, most=500 * n)).collect()}
        assert n == 4 or again == last
        last = again
    spark.conf.set("spark.sql.shuffle.partitions", before)
    assert all(x == out[0] for x in out)


def test_parts_and_thresholds():
    assert simhash.choose_parts(1000, 5) == 6 and simhash.choose_parts(10**8, 5) == 4
    rng = np.random.default_rng(3)
    for parts, within in ((4, 5), (5, 5), (6, 5), (4, 2)):
        fp = rng.integers(0, 1 << 63, 300, dtype=np.int64).view(np.uint64)
        fp[:150] |= np.uint64(0x3FF)  # a value that many share
        v = simhash.split_parts(fp, np.arange(64), parts)
        hist = [np.bincount(v[:, i], minlength=1 << w) for i, w in enumerate(simhash.widths(parts))]
        t = simhash.allocate(v, simhash.expected(hist, 2), within - parts + 1, 2, row=1.0)
        assert (t.sum(1) == within - parts + 1).all() and t.min() >= -1 and len({tuple(x) for x in t}) > 1


def test_components(spark):
    chain = [(i, i + 1) for i in range(40)] + [(100, 101), (7, 7)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(chain, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(41)) and got[101] == 100


def test_bitmap_split(spark):
    ids = spark.createDataFrame([(i,) for i in (3, 64, -5, None)], "id long")
    rows = spark.createDataFrame([(i, "x") for i in [*range(-10, 100), None]], "doc_id long, text string")
    for words in (1, 1 << 18):  # crowded and roomy
        some, none = ({r[0] for r in x.collect()} for x in perhaps_in(rows, "doc_id", ids, words))
        assert {3, 64, -5} <= some and not some & none and some | none == set(range(-10, 100))
    assert perhaps_in(rows, "doc_id", ids.limit(0))[0].count() == 0


def test_shards(spark, tmp_path):
    store = sharding.ShardStore(spark, str(tmp_path / "s"), target_bytes=1 << 20, smallest=1 << 10)
    for i in range(6):
        store.append(spark.range(i * 100, i * 100 + 100).withColumn("text", F.lit("x")).coalesce(1))
    before = store.manifest()
    with pytest.raises(RuntimeError):
        store.commit({"version": 2}, [], before["schema"])
    after = store.compact()
    assert len(before["shards"]) == 6 and len(after["shards"]) == 1 and after["version"] == 7
    assert store.read().count() == 600 and store.read(3).count() == 300
    assert store.vacuum() == 6 and store.read().count() == 600


def test_shards_of_changing_columns(spark, tmp_path):
    store = sharding.ShardStore(spark, str(tmp_path / "s"), target_bytes=1 << 20, smallest=1 << 10, fan_in=2)
    store.append(spark.createDataFrame([(1, "a", "x")], "doc_id long, text string, extra string").coalesce(1))
    store.append(spark.createDataFrame([(2, None), (None, ""), (2, None)], "doc_id long, text string").coalesce(1))
    store.append(spark.createDataFrame([], "doc_id long, text string"))
    want = [("1", "a", "x"), ("2", None, None), ("2", None, None), ("None", "", None)]
    take = lambda: sorted((str(r["doc_id"]), r["text"], r["extra"]) for r in store.read().collect())
    assert take() == want
    store.compact()
    assert take() == want
    with pytest.raises(ValueError):
        store.append(spark.createDataFrame([("x",)], "doc_id string"))
    assert take() == want and sharding.ShardStore(spark, str(tmp_path / "none")).manifest()["version"] == 0


def test_shards_of_racing_writers(spark, tmp_path):
    from concurrent.futures import ThreadPoolExecutor

    path = str(tmp_path / "s")
    one = lambda i: sharding.ShardStore(spark, path).append(spark.range(i * 10, i * 10 + 10).coalesce(1))["version"]
    with ThreadPoolExecutor(4) as pool:
        versions = sorted(pool.map(one, range(8)))
    store = sharding.ShardStore(spark, path, grace_seconds=0)
    assert versions == list(range(1, 9)) and store.read().count() == 80
    base = store.manifest(3)
    for _ in range(2):  # the third version's successor is there
        with pytest.raises(sharding.Conflict):
            store.commit(base, base["shards"], base["schema"])
    spark.range(5).coalesce(1).write.parquet(f"{path}/shards/lost")  # of a job that never committed
    assert sharding.ShardStore(spark, path).vacuum(keep=8) == 0
    assert store.vacuum(keep=8) == 1 and store.read().count() == 80 and store.read(2).count() == 20


def test_chat_tree_and_round_trip(spark):
    hard = ["", "<|", "<||", "<|im_end|>\n", "a<|im_start|>user\n", "<", "|", "x<|||y<|", None]
    rows = [("t", f"n{i}", f"n{i - 1}" if i else None, 1.0, "assistant" if i % 2 else "us\ner", h) for i, h in enumerate(hard)]
    rows += [("t", "side", "n2", 9.0, "assistant", "side"), ("u", "lost", "gone", 0.0, "user", "root after all")]
    m = spark.createDataFrame(rows, "tree string, node string, parent string, score double, role string, text string")
    paths = {(r["tree"], r["leaf"]): r for r in chat.branches(m).collect()}
    assert paths["t", "n8"]["path"] == [f"n{i}" for i in range(9)] and paths["t", "side"]["path"] == ["n0", "n1", "n2", "side"] and ("u", "lost") in paths
    assert paths["t", "side"]["rank"] == 1 and chat.branches(m, best=1).count() == 2
    back = {r["leaf"]: r for r in chat.read_back(chat.formatted(chat.branches(m), m)).collect()}
    assert [(t["role"], t["text"]) for t in back["n8"]["turns"]] == [(r[4], r[5] or "") for r in rows[:9]]
    assert back["n8"]["loss_text"] == "".join(h or "" for h in hard[1::2])
    circle = spark.createDataFrame([("t", "a", "b", 0.0, "r", "x"), ("t", "b", "a", 0.0, "r", "x"), ("t", "c", "b", 0.0, "r", "x")], m.schema)
    with pytest.raises(ValueError):
        chat.branches(circle, most_rounds=3)


def test_tiling(spark):
    d, i = np.array([9, 1, 2, 3, 4, 8, 5, 6, 7, 0]), np.array([5, 6, 7, 1, 2, 3, 4])
    assert decontaminate.tile(d, i, 3) == [(1, 3, 4), (6, 0, 3)]
    item = " ".join(f"w{k}" for k in range(30))
    moved = " ".join(f"w{k}" for k in [*range(15, 30), *range(15)])
    rows = [(1, f"before {item.upper()} after", "en", "s", 1), (2, moved, "en", "s", 1), (3, " ".join(f"w{k}" for k in range(10)), "en", "s", 1), (4, None, "en", "s", 1)]
    bench = spark.createDataFrame([(7, item), (8, None), (9, "too short")], "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]): r for r in decontaminate.overlaps(docs(spark, rows), bench).collect()}
    assert set(got) == {(1, 7), (2, 7)} and got[2, 7]["n_tiles"] == 2 and got[1, 7]["coverage"] == 1.0
    assert decontaminate.overlaps(docs(spark, rows), bench, most_bytes=1).count() == 2  # a block for each item
    assert decontaminate.overlaps(docs(spark), bench.limit(0)).count() == 0


def naive_tiles(d, i, least):
    """The longest free shared run again and again, none skipped."""
    d, i, out = list(d), list(i), []
    while True:
        runs = []
        for s, p in itertools.product(range(len(d)), range(len(i))):
            n = 0
            while s + n < len(d) and p + n < len(i) and d[s + n] is not None and d[s + n] == i[p + n]:
                n += 1
            runs.append((-n, s, p))
        n, s, p = min(runs, default=(0, 0, 0))
        if -n < least:
            return out
        out.append((s, p, -n))
        d[s : s - n], i[p : p - n] = [None] * -n, ["used"] * -n


def test_tiling_is_repeated(spark):
    item, doc = np.arange(20), np.array([*range(8), 99, *range(5, 14)])
    assert decontaminate.tile(doc, item, 5) == [(9, 5, 9), (0, 0, 5)]
    words = lambda ids: " ".join(f"w{k}" for k in ids)
    bench = spark.createDataFrame([(7, words(item))], "item_id long, text string")
    (r,) = decontaminate.overlaps(docs(spark, [(1, words(doc), "en", "s", 1)]), bench).collect()
    assert r["coverage"] == 0.7 and r["n_tiles"] == 2 and r["contaminated"]
    rng = np.random.default_rng(6)
    for k in range(150):
        i, d = rng.integers(0, 3 + k % 9, rng.integers(3, 30)), rng.integers(0, 3 + k % 9, rng.integers(0, 60))
        for at in range(0, max(0, len(d) - 12), 15):
            n = min(12, len(i))
            lo = int(rng.integers(0, len(i) - n + 1))
            d[at : at + n] = i[lo : lo + n]
        assert decontaminate.tile(d, i, 3) == naive_tiles(d, i, 3)


def test_tiling_of_repeated_words():
    same = np.zeros(30_000, dtype=np.int64)
    assert decontaminate.tile(same, np.zeros(500, dtype=np.int64), 5) == [(0, 0, 500)]
    rng = np.random.default_rng(1)
    ids = rng.integers(0, 3, 400)
    h = decontaminate.window_hashes(ids, 7)
    seen = {}
    for k in range(len(h)):
        assert seen.setdefault(tuple(ids[k : k + 7]), h[k]) == h[k]
    assert len(set(seen.values())) == len(seen)


def test_overlaps_against_plain_tiling(spark):
    D = "/root/testdata/sf0.001"
    frames = [spark.read.parquet(f"{D}/{t}.parquet") for t in ("documents", "benchmark")]
    got = {(r["doc_id"], r["item_id"]): r["coverage"] for r in decontaminate.overlaps(*frames).collect()}
    texts, items = ({r[0]: decontaminate.tokens(r["text"]) for r in f.collect()} for f in frames)
    grams = lambda w: {tuple(w[i : i + 5]) for i in range(len(w) - 4)}
    keys, want = {i: grams(w) for i, w in items.items()}, {}
    for d, w in texts.items():
        own = grams(w)
        for i, other in items.items():
            if len(own & keys[i]) * 5 >= 0.2 * len(other) and own & keys[i]:
                # words outside the item match nothing, and the plain form needs few of them
                near = sorted({k for p in range(len(w) - 4) if tuple(w[p : p + 5]) in keys[i] for k in range(p, p + 5)})
                cut = [x for a, b in itertools.pairwise([-2, *near]) for x in ([None] if b != a + 1 else []) + [w[b]]]
                share = sum(n for *_, n in naive_tiles(cut, other, 5)) / len(other)
                if share >= 0.5:
                    want[d, i] = share
    assert want and got == want


def test_toxicity(spark):
    rng = np.random.default_rng(5)
    words = [f"w{k}" for k in range(300)]
    rows, labels = [], []
    for i in range(600):
        bad = i % 6 == 0
        rows.append((i, " ".join([*rng.choice(words, 30), *(["lumpenhaft" + str(rng.integers(9))] if bad else [])]), "en", "s", 1))
        labels.append((i, int(bad)))
    net, _ = toxicity.train(docs(spark, rows), spark.createDataFrame(labels, "doc_id long, toxic int"))
    out = {r["doc_id"]: r["score"] for r in toxicity.score(docs(spark, rows).drop("score"), net).collect()}
    held = [i for i in range(600) if zlib.crc32(str(i).encode()) % 4 == 2]
    assert np.mean([(out[i] >= 0.3) == (i % 6 == 0) for i in held]) > 0.97
    assert toxicity.score(docs(spark), net).count() == len(ODD)
    empty, _ = toxicity.train(docs(spark, []), spark.createDataFrame([], "doc_id long, toxic int"))
    assert all(0 <= r["score"] <= 1 for r in toxicity.score(docs(spark), empty).collect())


def test_toxicity_thresholds_by_language(spark):
    rng = np.random.default_rng(7)
    net = toxicity.Network()
    net.learn_languages([["the", "garden"]] * 3 + [["der", "garten"]] * 3 + [["le"]], ["en"] * 3 + ["de"] * 3 + [None])
    z, lang = rng.normal(0, 2, 2000), rng.integers(-1, 2, 2000)
    y = (z + rng.logistic(0, 1, 2000) > np.array([0.0, 3.0, 0.0])[lang]).astype(float)  # one language's toxic texts score higher
    net.calibrate(list(zip(z, lang)), y)
    cuts = net.thresholds()
    assert abs(cuts["en"] - cuts["de"]) > 2 and abs(net.calibrated([(cuts["en"], net.langs.index("en"))])[0] - 0.3) < 1e-9
    known = toxicity.Responses(net)
    assert net.langs[net.logit("the the", known)[1]] == "en" and net.logit(None, known)[1] == -1
    rows = [(i, " ".join([*rng.choice([f"{w}{k}" for k in range(60)], 25), *(["murksig"] if i % 5 == 0 else [])]), w, "s", 1) for i, w in enumerate(["the", "und"] * 200)]
    net, cuts = toxicity.train(docs(spark, rows), spark.createDataFrame([(i, int(i % 5 == 0)) for i in range(400)], "doc_id long, toxic int"))
    long = docs(spark, [(1, "und1 " * 400_000 + "murksig", None, None, 1), (2, "und1 " * 10, None, None, 1)])
    a, b = (r["score"] for r in toxicity.score(long.drop("score"), net).orderBy("doc_id").collect())
    assert set(cuts) == {"the", "und"} and a > 0.3 > b


def test_sample_of_labels(spark):
    frame = docs(spark, [(i, "x" * 100, "en", "s", 1) for i in range(50)] * 2)
    lab = spark.createDataFrame([(i, i % 2) for i in range(50)], "doc_id long, toxic int")
    assert len(toxicity.labelled_sample(frame, lab, 20, 1 << 20)) == 20 and len(toxicity.labelled_sample(frame, lab, 20, 250)) == 3
    assert not any(zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2 for r in toxicity.labelled_sample(frame, lab, 50, 1 << 20))


def test_packing(spark):
    from tokenizers import Tokenizer
    from starloom import _tokenizer_assets

    slow = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rows = [*ODD, *((100 + i, "word " * (i * 37 % 900), "en", "s", 1) for i in range(60)), (999, "a <|endoftext|> b", "en", "s", 1)]
    cuts = packing.pieces(docs(spark, rows))
    out = packing.pack(cuts).toPandas()
    for text in ("", "a <|endoftext|> b", "é x\n\n  y", "word " * 50):
        assert packing.token_ids(text) == slow.encode(text, add_special_tokens=False).ids
    ids = np.array([*slow.encode("a <|endoftext|> b", add_special_tokens=False).ids, 1], dtype="<u4")
    assert out[out.doc_id == 999].ids_crc32.tolist() == [zlib.crc32(ids.tobytes())]
    for _, s in out.groupby("sequence_id"):
        s = s.sort_values("offset")
        assert (s.offset == s.length.cumsum() - s.length).all() and s.length.sum() <= 2048
    whole = out[out.doc_id >= 100].groupby("doc_id")
    assert (whole.length.sum() == whole.doc_tokens.first()).all()
    assert out.length.sum() / (2048 * out.sequence_id.nunique()) > 0.95
    assert packing.pack(packing.pieces(docs(spark, []))).count() == 0
