"""Operators across rows: near-duplicates, neighbours, mixing, components, the pipeline."""

import random
import re

import numpy as np
import pytest
from conftest import SMOKE, rows_of
from pyspark.sql import functions as F

from treelake.llm import common, cover_tree, hnsw, minhash, mixing, queries

WORDS = [f"w{i}" for i in range(3000)]


def brute_groups(n, linked):
    parent = list(range(n))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(n):
        for j in range(i):
            if linked(i, j):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def shingles(text, k=3):
    lower = (text or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))
    w = re.findall(r"[^\x20\x09-\x0D]+", lower)
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())


def near_copies(rnd, base, n, most):
    out = []
    for _ in range(n):
        w = base[:]
        for _ in range(rnd.randint(0, most)):
            w[rnd.randrange(len(w))] = rnd.choice(WORDS)
        out.append(" ".join(w))
    return out


def test_near_duplicates_equal_brute_force(spark, monkeypatch):
    rnd = random.Random(4)
    base = [rnd.choice(WORDS) for _ in range(150)]
    texts = near_copies(rnd, base, 120, 9) + [" ".join(rnd.choice(WORDS) for _ in range(rnd.randint(0, 60))) for _ in range(60)]
    texts += [None, "", " \t", "one", "One", "two words", "two words", "TWO words", texts[0], texts[0].upper().replace("W", "w"), "long " * 3000, "long " * 4000]
    sets = [shingles(t) for t in texts]
    want = brute_groups(len(texts), lambda i, j: sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 85 * len(sets[i] | sets[j]))
    table = spark.createDataFrame([(i, t, 1, "x") for i, t in enumerate(texts)], "doc_id long, text string, n long, bucket string")
    for block, one_task in ((512, 100_000), (16, 0)):
        monkeypatch.setattr(minhash, "BLOCK_CLASSES", block)
        monkeypatch.setattr(common, "HOT_ROWS", block)
        monkeypatch.setattr(minhash, "components", lambda e, limit=one_task: common.components(e, one_task_edges=limit))
        got = {r["doc_id"]: r for r in minhash.near_duplicates(table).collect()}
        assert [got[i]["component_id"] for i in range(len(texts))] == want
        assert [got[i]["n_shingles"] for i in range(len(texts))] == [len(s) for s in sets]
        assert all(got[i]["kept"] == (want[i] == i) for i in got)


def test_near_duplicates_odd_tables(spark):
    table = spark.createDataFrame([(None, "a b c d"), (5, "a b c d"), (5, "a b c d"), (3, "a b c d"), (None, None)], "doc_id long, text string")
    got = sorted((str(r["doc_id"]), str(r["component_id"])) for r in minhash.near_duplicates(table).collect())
    assert got == [("3", "3"), ("5", "3"), ("5", "3"), ("None", "None"), ("None", "None")]
    assert sorted(str(r[0]) for r in minhash.keep_one(table).select("doc_id").collect()) == ["3", "None", "None"]
    assert minhash.near_duplicates(table.where("false")).count() == 0
    thrice = spark.createDataFrame([(3, "a b c d", 1), (3, "a b c d", 2), (4, "a b c d", 1), (5, None, 1), (5, "x y z", 1)], "doc_id long, text string, nth__ int")
    assert sorted((r["doc_id"], r["text"]) for r in minhash.keep_one(thrice).select("doc_id", "text").collect()) == [(3, "a b c d"), (5, None)]
    assert minhash.keep_one(thrice.where("false")).columns == thrice.columns


def test_spread_join(spark):
    many = spark.range(5000).select(F.when(F.col("id") < 4000, 1).otherwise(F.col("id")).alias("k"), "id")
    one = spark.createDataFrame([(1, "hot"), (4001, "a"), (9999, "none")], "k long, v string")
    for how in ("inner", "left"):
        got = sorted(map(str, common.spread_join(many, one, "k", "id", how, 100).select("k", "id", "v").collect()))
        assert got == sorted(map(str, many.join(one, "k", how).select("k", "id", "v").collect()))


def test_super_minhash_estimates():
    rnd = np.random.default_rng(1)
    pool = rnd.integers(1, 2**63, 900).astype(np.uint64)
    a, b = np.unique(pool[:600]), np.unique(pool[300:])
    sig = minhash.signatures([a, b, np.array([7], np.uint64), np.empty(0, np.uint64)], 120)
    assert abs((sig[0] == sig[1]).mean() - 1 / 3) < 0.15
    assert (sig[3] == minhash.EMPTY).all() and len(np.unique(sig[2] >> np.uint64(32))) == 120
    assert (sig[0] >> np.uint64(32)).max() < 3


def test_word_hashes_cut_like_split():
    texts = ["a b", "", " x\ty\x0bz ", "é ü", "A"]
    raw = np.frombuffer("".join(texts).encode(), np.uint8)
    at = np.cumsum([0, *(len(t.encode()) for t in texts)])
    words, cut = minhash.word_hashes(raw, at)
    assert np.diff(cut).tolist() == [len(t.encode().split()) for t in texts]
    assert words[0] == words[-1]


def test_components(spark):
    rnd = random.Random(6)
    pairs = [(i, i + 1) for i in range(300)] + [(1000 + rnd.randrange(80), 1000 + rnd.randrange(80)) for _ in range(60)] + [(5, 5)]
    edges = spark.createDataFrame(pairs, "a long, b long").repartition(5)
    nodes = sorted({x for p in pairs for x in p})
    groups = brute_groups(len(nodes), lambda i, j: False)
    index = {x: i for i, x in enumerate(nodes)}
    links = {frozenset((index[a], index[b])) for a, b in pairs}
    groups = brute_groups(len(nodes), lambda i, j: frozenset((i, j)) in links)
    want = {x: nodes[groups[index[x]]] for x in nodes}
    for limit in (0, 100_000):
        got = {r["node"]: r["component"] for r in common.components(edges, one_task_edges=limit).collect()}
        assert {x: got.get(x, x) for x in nodes} == want
    assert common.components(edges.where("false"), one_task_edges=0).count() == 0


VECTORS = "vec_id long, embedding array<float>, label int, v string"


def vectors(spark, rnd, n=400, dims=16):
    rows = []
    for i in range(n):
        v = rnd.normal(size=dims) if i % 3 or not rows else np.array(rows[-1][1]) + rnd.normal(size=dims) * 0.05
        rows.append((i, [float(x) for x in np.float32(v)], i % 4, "x"))
    rows += [(n, None, 1, "x"), (n + 1, [0.0] * dims, 1, "x"), (n + 2, [float("nan")] * dims, 1, "x"), (n + 3, [1.0, None], 1, "x"), (n + 4, [], 1, "x"), (n + 5, rows[0][1], None, "x"), (n + 6, rows[0][1], 0, "x"), (n + 7, [1.0, 2.0], 1, "x")]
    return rows, spark.createDataFrame(rows, VECTORS)


def test_cover_tree_equals_brute_force(spark, monkeypatch):
    rows, table = vectors(spark, np.random.default_rng(2))
    fit = lambda r: r[1] and None not in r[1] and np.isfinite(r[1]).all() and any(r[1]) and r[2] is not None

    def linked(i, j):
        a, b = rows[i], rows[j]
        if not fit(a) or not fit(b) or a[2] != b[2] or len(a[1]) != len(b[1]):
            return False
        x, y = np.array(a[1]), np.array(b[1])
        return x @ y / (np.linalg.norm(x) * np.linalg.norm(y)) >= 0.98

    want = brute_groups(len(rows), linked)
    counts = [sum(linked(i, j) for j in range(len(rows)) if j != i) for i in range(len(rows))]
    for block in (2048, 30, 8):
        monkeypatch.setattr(cover_tree, "BLOCK_ROWS", block)
        got = {r["vec_id"]: r for r in cover_tree.near_vectors(table).collect()}
        assert [got[r[0]]["component_id"] for r in rows] == want and [got[r[0]]["n_links"] for r in rows] == counts
    assert cover_tree.near_vectors(table.where("false")).count() == 0


def test_cover_tree_dense_group():
    rng = np.random.default_rng(3)
    x = rng.normal(size=24) + rng.normal(size=(700, 24)) * 0.01
    links, forest = cover_tree.link_blocks(np.arange(700), np.ones(700, np.int64), x, np.zeros(700, int), 0.98)
    assert (links == 699).all() and len(forest) == 699


def test_cover_tree_counts_whole_nodes():
    """Clusters tight and loose, between two sides and within one: counts and components as by brute force."""
    rng = np.random.default_rng(8)
    for trial in range(12):
        centres = rng.normal(size=(6, 8))
        x = np.concatenate([c + rng.normal(size=(rng.integers(1, 60), 8)) * rng.choice([0.001, 0.02, 0.1, 0.2]) for c in centres])
        side = rng.integers(0, 2, len(x)) if trial % 2 else np.zeros(len(x), int)
        side[:2] = 0, trial % 2
        n = rng.integers(1, 5, len(x))
        unit = x / np.linalg.norm(x, axis=1)[:, None]
        near = (unit @ unit.T >= 0.98) & ~np.eye(len(x), dtype=bool)
        if trial % 2:
            near &= side[:, None] != side[None, :]
        links, forest = cover_tree.link_blocks(np.arange(len(x)), n, x, side, 0.98)
        assert links.tolist() == (near * n[None, :]).sum(1).tolist()
        want = brute_groups(len(x), lambda i, j, near=near: near[i, j])
        have = {frozenset(p) for p in forest}
        assert brute_groups(len(x), lambda i, j, have=have: frozenset((i, j)) in have) == want


def test_cover_tree_cells_lose_no_link():
    rng = np.random.default_rng(4)
    for dims in (2, 3, 8):
        x = rng.normal(size=(600, dims))
        x = (x / np.linalg.norm(x, axis=1)[:, None]).astype(np.float32)
        own, visits = cover_tree.cells_and_visits(x, x[rng.choice(600, 12, replace=False)], 0.2)
        i, j = np.nonzero(x @ x.T >= 0.98)
        assert all(own[a] == own[b] or own[b] in visits[a] or own[a] in visits[b] for a, b in zip(i.tolist(), j.tolist(), strict=True))
        assert sum(map(len, visits)) < 600 * 6


def test_cover_tree_links_in_any_row_order():
    rng = np.random.default_rng(2)
    angles = [np.array([0, 0.25, 0.10])]
    for n in (40, 80, 120):
        chain = np.cumsum(rng.uniform(0.1, 0.19, n))
        rng.shuffle(chain)
        angles.append(chain)
    for a in angles:
        x = np.stack([np.cos(a), np.sin(a)], 1)
        near = (x @ x.T >= 0.98) & ~np.eye(len(a), dtype=bool)
        links, forest = cover_tree.link_blocks(np.arange(len(a)), np.ones(len(a), np.int64), x, np.zeros(len(a), int), 0.98)
        assert links.tolist() == near.sum(1).tolist()
        least, todo = np.arange(len(a)), True
        while todo:
            new = np.where(near, least, len(a)).min(1).clip(max=least)
            todo, least = (new != least).any(), new
        assert len(forest) == len(a) - len(set(least.tolist()))


def test_graph_search_recall(spark):
    rng = np.random.default_rng(5)
    x = rng.normal(size=(3000, 32))
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)] + [(3000, None), (3020, [float("inf")] * 32), (3040, [0.0] * 32), (3060, [1.0])]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    index = hnsw.build_index(table, shard_rows=1000)
    out = hnsw.search_index(index, table.where("vec_id % 20 = 0"), 20, block_rows=60).collect()
    found = {}
    for r in out:
        found.setdefault(r["query_id"], []).append(r)
    assert set(found) == set(range(0, 3000, 20))
    hits = 0
    assert len(index.cells[32].centres) == 3 and 1 <= index.probes[32] <= 3
    for q, rs in found.items():
        rs.sort(key=lambda r: r["rank"])
        assert [r["rank"] for r in rs] == list(range(1, 21)) and q not in {r["vec_id"] for r in rs}
        assert all(abs(r["score"] - x[q] @ x[r["vec_id"]]) < 1e-9 for r in rs)
        assert [(-r["score"], r["vec_id"]) for r in rs] == sorted((-r["score"], r["vec_id"]) for r in rs)
        s = x @ x[q]
        s[q] = -np.inf
        hits += len({r["vec_id"] for r in rs} & set(np.argsort(-s)[:20].tolist()))
    assert hits / (20 * len(found)) >= 0.9


def test_graph_recall_on_clusters_and_copies(spark):
    """At the query's own settings; a query visits a few of many cells, and equal vectors come out by id."""
    rng = np.random.default_rng(9)
    centres = rng.normal(size=(60, 24)) * 3
    x = np.round((centres[rng.integers(0, 60, 6000)] + rng.normal(size=(6000, 24))), 2)
    x[1000:3000] = np.round(1.5 * x[1000], 2)
    x[3000:3030] = x[1000] + 0.5
    rows = [(int(i), [float(v) for v in r]) for i, r in enumerate(x)]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    index = hnsw.build_index(table, shard_rows=200)
    out = hnsw.search_index(index, table.where("vec_id % 20 = 0"), 20).collect()
    assert len(index.cells[24].centres) >= 20 and index.probes[24] < len(index.cells[24].centres)
    found = {}
    for r in sorted(out, key=lambda r: r["rank"]):
        found.setdefault(r["query_id"], []).append(r["vec_id"])
    assert set(found) == set(range(0, 6000, 20)) and all(len(set(v)) == 20 for v in found.values())
    hits = seen = 0
    for q, got in found.items():
        s = np.einsum("ij,j->i", x, x[q])
        order = [i for i in np.lexsort((np.arange(len(x)), -s)).tolist() if i != q][:20]
        least = s[order[-1]]
        hits += sum(s[i] >= least - 1e-9 for i in got)
        copies = [i for i in got if 1000 <= i < 3000]
        assert copies == [i for i in range(1000, 3000) if i != q][: len(copies)]
        seen += len(copies)
    assert hits / (20 * len(found)) >= 0.9 and seen >= 20


def test_graph_repeated_query_ids(spark):
    rng = np.random.default_rng(2)
    rows = [(i, [float(v) for v in rng.normal(size=4)]) for i in range(1, 60)]
    rows += [(100, [1.0, 0.0, 0.0, 0.0]), (100, [0.0, 1.0, 0.0, 0.0]), (100, [0.0, 1.0, 0.0, 0.0]), (None, [1.0] * 4)]
    got = hnsw.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), every=100).collect()
    assert len(got) == 40 and sorted(r["rank"] for r in got) == sorted(2 * list(range(1, 21)))
    x = np.array([v for _, v in rows[:59]])
    for axis in (0, 1):
        best = [int(i) + 1 for i in np.argsort(-x[:, axis])[:20]]
        assert set(best) <= {r["vec_id"] for r in got}


def test_graph_small_and_tied(spark):
    table = spark.createDataFrame([(0, [1.0, 0.0]), (20, [1.0, 0.0]), (7, [1.0, 0.0]), (3, [-1.0, 0.5])], "vec_id long, embedding array<double>")
    got = sorted((r["query_id"], r["rank"], r["vec_id"]) for r in hnsw.nearest(table).collect())
    assert got == [(0, 1, 7), (0, 2, 20), (0, 3, 3), (20, 1, 0), (20, 2, 7), (20, 3, 3)]
    assert hnsw.nearest(table.where("false")).count() == 0


def test_mixing(spark):
    rows = [(i, "big" if i % 10 else "small", "t", i) for i in range(4000)] + [(None, None, None, 1), (None, None, None, 1)]
    table = spark.createDataFrame(rows, "doc_id long, source string, text string, copy long")
    mixed = mixing.poisson_mix(table, weights={"big": 0.5, "small": 0.5}, total=8000).cache()
    by = {r["source"]: r["count"] for r in mixed.groupBy("source").count().collect()}
    assert abs(by["big"] - 4000) < 300 and abs(by["small"] - 4000) < 500 and None not in by
    assert sorted(map(tuple, mixed.select("doc_id", "copy").collect())) == sorted(map(tuple, mixing.poisson_mix(table, weights={"big": 0.5, "small": 0.5}, total=8000).select("doc_id", "copy").collect()))
    assert mixing.poisson_mix(table).where("source is null").count() % 2 == 0
    assert mixing.poisson_mix(table.where("false")).count() == 0
    steps = spark.range(1).select(mixing.poisson_steps(F.lit(3.5)).alias("s")).first()["s"]
    assert abs(steps[-1] - 1) < 1e-12 and abs(steps[0] - np.exp(-3.5)) < 1e-15


def test_pipeline_stages(spark):
    import corpus_pipeline

    docs = common.load(spark, SMOKE, "documents")
    base = {r["doc_id"]: r["text"] for r in docs.collect()}
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        docs = common.stage(stage(spark, docs, SMOKE), "test-stage")
        kept[name] = docs
        if name != "byte_bpe":
            assert set(docs.columns) == set(common.load(spark, SMOKE, "documents").columns)
    first = {r["doc_id"] for r in kept["language_id"].collect()}
    assert len(first) >= 0.99 * len(base)
    sets = {i: shingles(base[i], 5) for i in first}
    ids = sorted(first)
    groups = brute_groups(len(ids), lambda i, j: sets[ids[i]] and sets[ids[j]] and 100 * len(sets[ids[i]] & sets[ids[j]]) >= 80 * len(sets[ids[i]] | sets[ids[j]]))
    assert {r["doc_id"] for r in kept["minhash_near_dedup"].collect()} == {ids[i] for i, g in enumerate(groups) if g == i}
    from treelake.llm.secrets import Scanner, BASE_RULES
    import pyarrow as pa

    clean = [r["text"] for r in kept["secret_scan"].collect()]
    assert not any(Scanner(BASE_RULES).scan(pa.array(clean)))
    assert kept["byte_bpe"].count() == kept["poisson_mixing"].count()


@pytest.mark.parametrize("name", ["op8_cover_tree", "op9_minhash", "op10_mixing"])
def test_queries_match_sql(spark, duck, name):
    assert rows_of(queries.QUERIES[name](spark, SMOKE).toPandas()) == rows_of(duck.execute(queries.ORACLE[name]).df())


def test_mixing_with_many_sources(spark, monkeypatch):
    """Beyond the broadcast, and with a hot source, the copies are the same."""
    rows = [(i, None if i % 7 == 0 else "hot" if i % 2 else f"s{i % 40}", "t", i) for i in range(1500)]
    table = spark.createDataFrame(rows, "doc_id long, source string, text string, at__ int")
    shown = lambda: sorted(map(str, mixing.poisson_mix(table).collect()))
    want = shown()
    monkeypatch.setattr(mixing, "MAX_BROADCAST", 3)
    monkeypatch.setattr(common, "HOT_ROWS", 50)
    assert len(want) > 1000 and shown() == want


# --- the pipeline ------------------------------------------------------------

ODD_DOCS = [
    (1, "a short text of seven plain words", "en", "s0", 33), (2, "a short text of seven plain words", "en", "s0", 33), (None, "a short text of seven plain words", "en", None, None),
    (3, None, "en", "s0", 0), (4, "", None, "", 0), (5, " ", "fr", None, 1), (6, "123 456", "en", "s1", 7), (7, "word " * 60_000, "en", "s1", 300_000), (8, "x" * 400_000, "de", "s1", 400_000),
    (9, "token=abcdefghij é \U0001f600 tail", "fr", "s1", 30), (9, "token=abcdefghij é \U0001f600 tail", "fr", "s1", 30), (10, "</s>[INST] text", None, "s2", 15),
]
CLASHING = "lang_pred string, score double, spans string, spans__ string, copy int, shuffle_key string, nth__ int, kept boolean, bands int, host string"


@pytest.mark.parametrize("stage_no", range(5))
def test_pipeline_stages_on_odd_input(spark, stage_no):
    """Nulls in any column, empty and very long texts, repeated rows, clashing columns, an empty table."""
    import corpus_pipeline

    name, fn = corpus_pipeline.STAGES[stage_no]
    table = spark.createDataFrame(ODD_DOCS, "doc_id long, text string, lang string, source string, n_chars long")
    for field in CLASHING.split(", "):
        column, kind = field.split()
        table = table.withColumn(column, F.lit(None).cast(kind))
    out = fn(spark, table, SMOKE)
    rows = out.collect()
    assert len(fn(spark, table.where("false"), SMOKE).collect()) == 0
    if name != "byte_bpe":
        assert out.columns == table.columns
    ids = [r["doc_id"] for r in rows]
    if name == "language_id":
        assert {3, 4, 5, 6}.isdisjoint(ids) and {1, 2, 7, 9} <= set(ids)
    if name == "minhash_near_dedup":
        assert ids.count(1) == 1 and 2 not in ids and ids.count(9) == 1 and ids.count(None) == 1 and {3, 4, 5, 6, 7, 8, 10} <= set(ids)
    if name == "secret_scan":
        assert len(rows) == len(ODD_DOCS) and {r["text"] for r in rows if r["doc_id"] == 9} == {"[assign] é \U0001f600 tail"}
    if name == "poisson_mixing":
        assert set(ids) <= {r[0] for r in ODD_DOCS} and len({r["text"] for r in rows if r["doc_id"] == 7}) <= 1
    if name == "byte_bpe":
        assert len(rows) == len(ODD_DOCS) and all(len(r["ids"]) == r["n_tokens"] for r in rows)


def test_pipeline_equals_its_operators(spark):
    """All stages on the smoke table against brute force: languages by the trained net, groups, spans and ids one text at a time."""
    import corpus_pipeline

    from treelake.llm import byte_bpe, language_id, secrets

    docs = spark.read.parquet(f"{SMOKE}/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    net = language_id.train(docs)
    kept = []
    for r in docs.collect():
        raw = (r["text"] or "").encode()
        x, _ = language_id.windows_of(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]), net.span)
        if any(c.isalpha() for c in r["text"] or "") and net.probabilities(x).mean(axis=0).max() >= corpus_pipeline.MIN_SCORE:
            kept.append(r)
    sets = [shingles(r["text"], 5) for r in kept]
    groups = brute_groups(len(kept), lambda i, j: sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]))
    least = {}
    for i, g in enumerate(groups):
        least[g] = min(least.get(g, 1 << 60), kept[i]["doc_id"])
    alone = [r for i, r in enumerate(kept) if least[groups[i]] == r["doc_id"]]
    frame = spark.createDataFrame(alone, docs.schema)
    clean = {r["doc_id"]: r["text"] for r in secrets.redact(frame).collect()}
    copies = {}
    for r in mixing.poisson_mix(frame).select("doc_id").collect():
        copies[r[0]] = copies.get(r[0], 0) + 1
    texts = spark.createDataFrame([(i, t) for i, t in clean.items()], "doc_id long, text string")
    ids = {r["doc_id"]: r["ids"] for r in byte_bpe.encode_documents(texts).collect()}
    got = sorted((r["doc_id"], r["n_tokens"], tuple(r["ids"])) for r in corpus_pipeline.run(spark, SMOKE).collect())
    assert got == sorted((i, len(ids[i]), tuple(ids[i])) for i, n in copies.items() for _ in range(n))


def test_wide_rows_are_picked_without_a_shuffle(spark):
    from treelake.llm.common import pick_rows, stage

    wide = spark.range(200).selectExpr("nullif(id, 3) as id", "repeat('x', 50) as text")
    ids = stage(spark.range(0, 200, 7), "ids")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")  # what Spark estimates must not matter
    try:
        for how, n in (("left_semi", 29), ("left_anti", 171)):
            near, far = pick_rows(wide, ids, "id", how), pick_rows(wide, ids, "id", how, most=0)
            assert "BroadcastHashJoin" in near._jdf.queryExecution().executedPlan().toString()
            assert sorted(map(str, near.collect())) == sorted(map(str, far.collect())) and near.count() == n
        kept = minhash.keep_one(spark.createDataFrame([(i, f"one two three four {i % 5}") for i in range(20)], "doc_id long, text string"))
        assert "SortMergeJoin" not in kept._jdf.queryExecution().executedPlan().toString() and kept.count() == 5
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
