"""Jaccard join and embedding near-duplicates against brute force, and their defined cases."""

import random
import tracemalloc
from math import comb

import numpy as np
from conftest import SMALL

from evenmerge.llm import graph, hnsw, jaccard


def words_set(text):
    w = (text or "").lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute_links(rows):
    sets = [words_set(t) for _, t in rows]
    links, parent = [0] * len(rows), list(range(len(rows)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and both >= 0.8 * (len(sets[i]) + len(sets[j]) - both):
                links[i] += 1
                links[j] += 1
                parent[root(i)] = root(j)
    ids = {}
    for i, (d, _) in enumerate(rows):
        ids.setdefault(root(i), []).append(d)
    return links, [min((d for d in ids[root(i)] if d is not None), default=None) for i in range(len(rows))]


def vocabulary(rng, n=400):
    return ["".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 7))) for _ in range(n)]


def mutated(rng, text, words, changes):
    out = text.split()
    for _ in range(changes):
        out[rng.randrange(len(out))] = rng.choice(words)
    return " ".join(out)


def test_join_equals_brute_force(spark):
    rng = random.Random(3)
    words = vocabulary(rng)
    base = [" ".join(rng.choice(words) for _ in range(rng.randint(30, 200))) for _ in range(12)]
    rows = []
    for k, text in enumerate(base):
        rows += [text] + [mutated(rng, text, words, c) for c in (1, 1, 2, 3, 5, 9, 14)] + [text] * (k % 3)
    rows += ["", None, "one two", "one two", "One TWO", "a", "   ", "x " * 30_000]
    rng.shuffle(rows)
    rows = [(i, t) for i, t in enumerate(rows)]
    df = spark.createDataFrame([(d, t, "s", 1.0) for d, t in rows], "doc_id bigint, text string, key string, sig double")
    got = {r.doc_id: (r.n_links, r.component_id, r.kept) for r in jaccard.join(df).collect()}
    links, component = brute_links(rows)
    assert got == {d: (links[i], component[i], component[i] == d) for i, (d, _) in enumerate(rows)}


def test_large_group_is_counted_without_pairs(spark):
    rng = random.Random(4)
    words = vocabulary(rng, 2000)
    text = " ".join(rng.choice(words) for _ in range(300))
    rows = [(i, mutated(rng, text, words, 2)) for i in range(450)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    links, component = brute_links(rows)
    got = {r.doc_id: (r.n_links, r.component_id) for r in jaccard.join(df).collect()}
    assert got == {d: (links[i], component[i]) for i, (d, _) in enumerate(rows)}


def test_large_group_sends_a_link_a_class_through_the_rounds(spark, monkeypatch):
    # each block pair has a forest of its own: 32 bands of them were a number of links by the square of the group
    rng = random.Random(6)
    words = vocabulary(rng, 2000)
    text = " ".join(rng.choice(words) for _ in range(60))
    far = mutated(rng, text, words, 5)
    rows = [(i, mutated(rng, text if i % 12 else far, words, 1 + i % 3)) for i in range(700)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    sent = []

    def counted(links, n, one=graph._round):
        sent.append(n)
        return one(links, n)

    monkeypatch.setattr(graph, "_round", counted)
    got = {r.doc_id: (r.n_links, r.component_id) for r in jaccard.join(df).collect()}
    links, component = brute_links(rows)
    assert got == {d: (links[i], component[i]) for i, (d, _) in enumerate(rows)}
    assert sent and max(sent) < len(rows)


def test_united_equals_components(spark):
    rng = random.Random(7)
    pairs = [(at + rng.randrange(nodes), at + rng.randrange(nodes)) for at, nodes, n in ((0, 200, 80), (1000, 200, 190), (2000, 40, 700)) for _ in range(n)]
    df = spark.createDataFrame([*pairs, (None, 3), (5, 5)], "a bigint, b bigint")
    whole = sorted(map(tuple, graph.components(df).collect()))
    assert sorted(map(tuple, graph.united(df).collect())) == whole
    first = graph.stage_table(graph.components(df.where("a % 3 = 0")), "roots")
    assert sorted(map(tuple, graph.joined(first, df.where("a % 3 <> 0")).collect())) == whole


def test_bucket_in_several_components_is_compared_across_blocks(spark):
    # two halves of a bucket that link only across its blocks: every pair of different roots must meet
    rng = np.random.default_rng(5)
    sig = rng.integers(0, 1 << 16, jaccard.HASHES, dtype=np.uint16)
    other = sig.copy()
    other[: jaccard.HASHES // 2] += 1
    rows = [(b"%04d" % i, "m" if i < 250 else "f%04d" % i, (sig if i % 2 else other).tobytes()) for i in range(500)]
    df = spark.createDataFrame([(1, k, bytearray(r.encode()), bytearray(s)) for k, r, s in rows], "h bigint, key binary, root binary, sig binary")
    few, many = df.where("root <> cast('m' as binary)"), df.where("root = cast('m' as binary)")
    n = jaccard.F.lit(250)
    dealt = jaccard.in_block_pairs(few, ["h"], "key", n, 60).unionByName(jaccard.between_blocks(few, many, "key", n, n, 60))
    met = dealt.alias("x").join(dealt.alias("y"), ["h", "bi", "bj"]).where("x.key < y.key and (bi = bj or x.side <> y.side)")
    pairs = {(bytes(r.a), bytes(r.b)) for r in met.selectExpr("x.key a", "y.key b").collect()}
    assert pairs == {(a, b) for a, x, _ in rows for b, y, _ in rows if a < b and x != y}
    edges = jaccard._survivor_forest(dealt, jaccard.THRESHOLD, jaccard.TOLERANCE)
    roots = {bytes(r.node).decode(): bytes(r.root).decode() for r in graph.components(edges).collect()}
    assert len(roots) == 251 and len(set(roots.values())) == 1


def test_whole_table(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    links, component = brute_links(rows)
    got = {r.doc_id: (r.n_links, r.component_id) for r in jaccard.join(docs).collect()}
    assert got == {d: (links[i], component[i]) for i, (d, _) in enumerate(rows)}


def test_repeated_rows_null_ids_and_empty_table(spark):
    schema = "doc_id bigint, text string, lang string"
    text = "a b c d e f g h"
    df = spark.createDataFrame([(5, text, "x"), (5, text, "x"), (None, text, "y"), (7, None, None), (None, "", None)], schema)
    got = sorted(((r.doc_id, r.n_links, r.component_id) for r in jaccard.join(df).collect()), key=str)
    assert got == sorted([(5, 2, 5), (5, 2, 5), (None, 2, 5), (7, 0, 7), (None, 0, None)], key=str)
    kept = jaccard.one_of_each(df)
    assert kept.columns == df.columns
    assert sorted((r.doc_id, r.text) for r in kept.where("doc_id is not null").collect()) == [(5, text), (7, None)]
    assert kept.where("text = ''").count() == 1 and kept.where("text is null").count() == 1
    only_null = spark.createDataFrame([(None, text, "a"), (None, text, "b")], schema)
    assert jaccard.one_of_each(only_null).count() == 1
    assert jaccard.join(df.limit(0)).count() == 0


def test_posterior_bounds():
    for n in (32, 64, 160):
        m = jaccard.least_matches(0.8, 1e-6, n)
        tail = lambda k: sum(comb(n + 1, i) * 0.8**i * 0.2 ** (n + 1 - i) for i in range(k + 1))  # noqa: E731, B023
        assert tail(m) >= 1e-6 and (m == 0 or tail(m - 1) < 1e-6)


def test_components_of_a_long_chain_and_a_star(spark):
    chain = [(i, i + 1) for i in range(60)]
    star = [(1000, 1000 + i) for i in range(1, 200)]
    df = spark.createDataFrame([*chain, *star, (5, 5), (None, 3)], "a bigint, b bigint")
    got = {r.node: r.root for r in graph.components(df).collect()}
    assert got == {**{i: 0 for i in range(61)}, **{1000 + i: 1000 for i in range(200)}}


def test_components_keep_each_plan_small(spark, monkeypatch):
    # a round in one plan had 48 broadcasts and 189 exchanges, and took more than the driver's memory
    plans = []

    def seen(df, name, write=graph.stage_table):
        plans.append(df._jdf.queryExecution().toString().split("== Physical Plan ==")[1])
        return write(df, name)

    monkeypatch.setattr(graph, "stage_table", seen)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    pairs = [(i, i + 1) for i in range(20)] + [(100, 100 + i) for i in range(1, 400)]
    try:
        got = {r.node: r.root for r in graph.components(spark.createDataFrame(pairs, "a bigint, b bigint")).collect()}
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert got == {**{i: 0 for i in range(21)}, **{100 + i: 100 for i in range(400)}}
    assert max(p.count("Exchange") for p in plans) <= 12 and max(p.count("BroadcastExchange") for p in plans) <= 2


def brute_vectors(rows, threshold=0.9):
    links, parent = [0] * len(rows), list(range(len(rows)))
    unit = []
    for _, v in rows:
        ok = v is not None and len(v) and all(x is not None and np.isfinite(x) for x in v) and any(v)
        w = np.array(v, float) / np.abs(v).max() if ok else None
        unit.append(w / np.linalg.norm(w) if ok else None)

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if unit[i] is not None and unit[j] is not None and len(unit[i]) == len(unit[j]) and unit[i] @ unit[j] >= threshold:
                links[i] += 1
                links[j] += 1
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    ids = {}
    for i, (d, _) in enumerate(rows):
        ids.setdefault(root(i), []).append(d)
    return {d: (links[i], min(ids[root(i)])) for i, (d, _) in enumerate(rows)}


def test_hnsw_equals_brute_force(spark):
    rng = np.random.default_rng(1)
    rows = []
    for c in range(6):
        centre = rng.normal(size=16)
        rows += [(centre + rng.normal(size=16) * 0.18 * (1 + c % 3)).tolist() for _ in range(60)]
    rows += rng.normal(size=(150, 16)).tolist()
    rows += [rows[0]] * 5 + [[2 * x for x in rows[1]]]
    rows += [None, [0.0] * 16, [float("nan")] + [1.0] * 15, [None] + [1.0] * 15, [float("inf")] * 16, [1e-200] * 16, [1e200] * 16, [1.0, 1.0]]
    rows = list(enumerate(rows))
    df = spark.createDataFrame([(d, v, 1, "x") for d, v in rows], "vec_id bigint, embedding array<double>, label int, unit string")
    got = {r.vec_id: (r.n_links, r.component_id) for r in hnsw.near_duplicates(df, shard=100, shards=3).collect()}
    want = brute_vectors(rows)
    found, true = sum(v[0] for v in got.values()), sum(v[0] for v in want.values())
    assert found >= 0.98 * true and all(got[d][0] <= want[d][0] for d in got)
    assert sum(got[d][1] == want[d][1] for d in got) >= 0.98 * len(got)
    assert hnsw.near_duplicates(df.limit(0)).count() == 0


def test_hnsw_audit_and_widening():
    rng = np.random.default_rng(2)
    centre = rng.normal(size=32)
    v = centre + rng.normal(size=(700, 32)) * 0.1
    v = np.concatenate([v, rng.normal(size=(500, 32))])
    v /= np.linalg.norm(v, axis=1)[:, None]
    g = hnsw.audited(hnsw.build(v.astype(np.float32)), 0.9)
    found = np.zeros((len(v), len(v)), bool)
    for who, node in hnsw.search(g, v.astype(np.float32), 0.9, g.beam):
        found[who, node] = True
    truth = v @ v.T >= 0.9
    assert (found & truth).sum() >= 0.99 * truth.sum()


def test_hnsw_audit_takes_bounded_memory():
    rng = np.random.default_rng(4)
    v = rng.normal(size=(60_000, 8)).astype(np.float32)
    v /= np.linalg.norm(v, axis=1)[:, None]
    # no walks, only what the audit itself holds: all pairs are below the threshold
    g = hnsw.Graph(v, [np.full((len(v), 2), -1, dtype=np.int64)], 0)
    tracemalloc.start()
    hnsw.audited(g, 1.0, asked=v[:512])
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 80e6


def test_hnsw_met_groups_are_named_once():
    who, group = hnsw._met(np.array([1, 1, 0, 1]), np.array([7, 7, 7, 3]))
    assert sorted(zip(who.tolist(), group.tolist())) == [(0, 7), (1, 3), (1, 7)]


def test_hnsw_on_embeddings_with_planted_groups(spark):
    rows = [(r.vec_id, list(r.embedding)) for r in spark.read.parquet(f"{SMALL}/embeddings.parquet").collect()]
    rng = np.random.default_rng(9)
    for k, size in enumerate((2, 3, 5, 12, 40, 300)):
        centre = np.array(rows[17 * k][1], float)
        noise = rng.normal(size=(size, len(centre))) * np.linalg.norm(centre) / len(centre) ** 0.5 * 0.2
        rows += [(100_000 + 1000 * k + i, v.tolist()) for i, v in enumerate(centre + noise)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = {r.vec_id: (r.n_links, r.component_id) for r in hnsw.near_duplicates(df).collect()}
    want = brute_vectors(rows)
    assert sum(v[0] for v in want.values()) > 50_000
    assert sum(v[0] for v in got.values()) >= 0.98 * sum(v[0] for v in want.values()) and all(got[d][0] <= want[d][0] for d in got)
    assert sum(got[d] == want[d] for d in got) >= 0.98 * len(got)


def test_hnsw_graph_without_links_is_compared_outright():
    rng = np.random.default_rng(7)
    v = rng.normal(size=(2000, 16))
    v[1000:] = v[:1000] + rng.normal(size=(1000, 16)) * 0.05
    v = (v / np.linalg.norm(v, axis=1)[:, None]).astype(np.float32)
    g = hnsw.build(v)
    for level in g.levels:
        level[:] = -1
    g = hnsw.audited(g, 0.9)
    assert g.beam == 0 and not g.groups.any()


def test_hnsw_rows_with_repeated_and_null_ids(spark):
    v = [1.0, 2.0, 3.0]
    df = spark.createDataFrame([(4, v), (4, v), (None, v), (2, [-1.0, 0.0, 0.0])], "vec_id bigint, embedding array<double>")
    got = sorted(((r.vec_id, r.n_links, r.component_id, r.kept) for r in hnsw.near_duplicates(df).collect()), key=str)
    assert got == sorted([(4, 2, 4, True), (4, 2, 4, True), (None, 2, 4, False), (2, 0, 2, True)], key=str)
