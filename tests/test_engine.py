"""Kernels, plans and properties of the search engine."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from relvec.functions import arrays, distance
from relvec.operators import baselines, build, codebook, filterorder, localindex, measure, route, search, store
from relvec.operators.codebook import Codebook
from relvec.operators.graph import Graph
from relvec.plans import cost, planner
from relvec.session import table
from relvec.sources import vecfiles, vectors
from relvec.workloads import experiments, registry, retrieval


@pytest.fixture(scope="module")
def small(spark, sf):
    e, q, book = retrieval.world(spark, sf)
    return e.cache(), q.cache(), book


def points(n=400, d=24, seed=1):
    rng = np.random.default_rng(seed)
    c = rng.standard_normal((12, d)) * 2
    return (c[rng.integers(0, 12, n)] + rng.standard_normal((n, d)) * 0.5).astype(np.float32)


def frame(spark, x):
    return spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<float>")


@pytest.mark.parametrize("metric", distance.METRICS)
def test_nearest_equals_full_sort(metric):
    x, q = points(), points(30, seed=2)
    i, d = distance.nearest(q, x, 7, metric, row_tile=8, col_tile=50)
    full = np.round(distance.rows(q, np.broadcast_to(x, (30, *x.shape)), metric), 12)
    order = np.lexsort((np.broadcast_to(np.arange(len(x)), full.shape), full), axis=1)[:, :7]
    assert np.array_equal(i, order) and np.allclose(d, np.take_along_axis(full, order, 1))


def test_payload_round_trip():
    meta, data = arrays.load(arrays.dump({"a": 1}, ids=np.arange(3), x=np.zeros((3, 2), np.float32), none=np.zeros((0, 4))))
    assert meta == {"a": 1} and data["x"].shape == (3, 2) and data["none"].shape == (0, 4)


@pytest.mark.parametrize("bits", range(1, 9))
def test_bit_packing(bits):
    u = np.random.default_rng(bits).integers(0, 1 << bits, (5, 32)).astype(np.uint8)
    assert np.array_equal(localindex.unpack_bits(localindex.pack_bits(u, bits), 32, bits), u)


def test_rotation_keeps_lengths_and_products():
    x = points(20, 24)
    for rotation in ("hadamard", "qr"):
        y = localindex.rotate(x, 3, rotation)
        assert np.allclose(x.astype(float) @ x.T, y @ y.T, atol=1e-5)


@pytest.mark.parametrize("metric", distance.METRICS)
def test_local_indexes(metric):
    x, q = points(600), points(40, seed=5)
    ids = np.arange(600) * 3
    exact, _ = distance.nearest(q, x, 10, metric)
    found = {}
    for kind, params in (("FLAT", {}), ("IVF_FLAT", {"probes": 1000}), ("SQ8", {}), ("RBQ1", {}), ("RBQ4", {}), ("RBQ8", {}), ("HNSW", {"ef": 100}), ("HNSW_SQ", {"ef": 100})):
        got, d, _ = localindex.search(localindex.fit(kind, ids, x, metric), q, 10, **params)
        assert (np.diff(d, axis=1) >= -1e-12).all()
        found[kind] = np.mean([len(set(a) & set(ids[b])) / 10 for a, b in zip(got, exact)])
    assert found["FLAT"] == found["IVF_FLAT"] == 1
    assert found["RBQ1"] < found["RBQ4"] <= found["RBQ8"] and found["RBQ8"] > 0.95 and found["SQ8"] > 0.9
    assert found["HNSW"] > 0.9 and found["HNSW_SQ"] > 0.8


def test_payload_depends_on_rows_alone():
    x, ids = points(50), np.arange(50)
    p = np.random.default_rng(0).permutation(50)
    for kind in ("FLAT", "RBQ4", "IVF_FLAT"):
        assert localindex.fit(kind, ids, x) == localindex.fit(kind, ids[p], x[p])


def test_small_and_degenerate_segments():
    for kind in localindex.REGISTRY:
        for x in (np.zeros((1, 8), np.float32), np.ones((3, 8), np.float32)):
            i, d, _ = localindex.search(localindex.fit(kind, np.arange(len(x)), x), np.zeros((2, 8)), 5)
            assert i.shape == (2, 5) and (i[:, len(x) :] == -1).all() and np.isinf(d[:, len(x) :]).all()
    with pytest.raises(MemoryError):
        localindex.fit("HNSW", np.arange(60_000), np.zeros((60_000, 2), np.float32))
    with pytest.raises(ValueError):
        localindex.get("NOPE")


def test_registered_type_runs_through_the_engine(spark, small):
    e, q, book = small
    localindex.register("REVERSED", lambda ids, x, metric, name, **_: arrays.dump({"type": name, "metric": metric}, ids=ids[::-1], x=x[::-1]), localindex._flat_search)
    a = planner.similarity_topk(e, q, 5, codebook=book, nprobe=4, index_type="FLAT")
    meta, data = arrays.load(localindex.fit("REVERSED", np.arange(3), np.eye(3)))
    assert data["ids"].tolist() == [2, 1, 0] and a.count() == 5 * q.count()


def test_graph_search_recall():
    x, q = points(800, 16), points(50, 16, 9)
    g = Graph.build(x, "l2", 16, 64)
    i, _, work = g.search(q, 10, 64)
    exact, _ = distance.nearest(q, x, 10, "l2")
    assert np.mean([len(set(a) & set(b)) / 10 for a, b in zip(i, exact)]) > 0.9 and work < 50 * 800
    empty = Graph.build(np.zeros((1, 4)), "l2").search(np.zeros((2, 4)), 3, 8)[0]
    assert empty.shape == (2, 1)


def test_routers_agree_with_sql(spark, small):
    e, q, book = small
    a = {(r.qid, r.probe_rank): r.cell_id for r in route.expand(q, book, 3).collect()}
    b = {(r.qid, r.probe_rank): r.cell_id for r in route.expand_sql(q, book.to_df(spark), 3).collect()}
    assert a == b
    wide = {(r.qid, r.probe_rank): r.cell_id for r in route.expand(q, book, 3, "tree", fan=100).collect()}
    graph = {(r.qid, r.probe_rank): r.cell_id for r in route.expand(q, book, 3, "graph", ef_search=64).collect()}
    assert wide == a and np.mean([graph[k] == v for k, v in a.items()]) > 0.9


def test_codebook_training_lowers_cost_and_is_stored(spark, sf, tmp_path):
    df = frame(spark, points())
    costs = []
    for iters in (1, 4):
        book = codebook.train(df, 12, iters=iters, tol=0)
        costs.append(codebook.partial_sums(df, book.centroids, "l2")[2])
    assert costs[1] <= costs[0]
    for init in ("sample", "parallel"):
        assert codebook.train(df, 12, iters=2, init=init).k == 12
    flat, owner = codebook.train_tree(df, 3, 4, iters=2)
    assert flat.k <= 12 and len(owner) == flat.k
    unit = codebook.train(df, 5, "cosine", iters=2)
    assert np.allclose(np.linalg.norm(unit.centroids, axis=1), 1)
    path = str(tmp_path / "book")
    version = book.save(spark, path)
    assert np.allclose(Codebook.load(spark, path, version).centroids, book.centroids)
    assert book.nbytes() == 12 * 24 * 4 and codebook.scaled_k(100, 10_000, 40) == 4
    assert codebook.train_mllib(df, 6, 2).k == 6


def test_large_codebook_is_a_mapped_file(spark):
    book = Codebook(points(64, 8))
    shared = codebook.Shared(spark, book, limit=10)
    cents, ids = shared.get()
    assert shared.broadcast is None and np.allclose(cents, book.centroids) and ids.tolist() == list(range(64))


def test_full_probe_equals_brute_force(spark, small):
    e, q, book = small
    rows = lambda df: sorted(map(tuple, df.select("qid", F.col("rank").alias("k"), "id").collect()))
    want = rows(baselines.brute_force(q, e, 7))
    assert rows(planner.similarity_topk(e, q, 7, codebook=book, nprobe=book.k)) == want
    for cap in (1, 5, 10_000):
        assert rows(planner.similarity_topk(e, q, 7, codebook=book, nprobe=book.k, segment_cap=cap)) == want
    assert rows(planner.similarity_topk(e.repartition(7), q.repartition(3), 7, codebook=book, nprobe=book.k, layout="by_segment", segment_cap=9)) == want


def test_engine_equals_monolith(spark, small):
    e, q, book = small
    rows, qs = e.orderBy("id").collect(), q.orderBy("qid").collect()
    mono = baselines.Monolith(book).fit(np.array([r.id for r in rows]), np.array([r.vec for r in rows], np.float32))
    for p in (1, 3):
        i, _ = mono.search(np.array([r.qvec for r in qs], np.float32), 5, p)
        got = {}
        for r in planner.similarity_topk(e, q, 5, codebook=book, nprobe=p).collect():
            got.setdefault(r.qid, {})[r["rank"]] = r.id
        for r, want in zip(qs, i):
            assert [got[r.qid][k + 1] for k in range(len(got[r.qid]))] == [x for x in want.tolist() if x >= 0]


def test_plans(spark, small):
    e, q, book = small
    df = planner.similarity_topk(e, q, 5, codebook=book, nprobe=2)
    text = df._jdf.queryExecution().executedPlan().toString()
    assert "ArrowAggregatePython" in text and planner.index_side_exchanges(df) == 0
    assert text.count("WindowGroupLimit") == 2 and "SortMergeJoin" in text
    e.createOrReplaceTempView("pl_docs")
    q.createOrReplaceTempView("pl_q")
    via = planner.sql(spark, planner.LEVEL2_SQL.format(docs="pl_docs", queries="pl_q", k=5).replace("top_k => 5", "top_k => 5, nprobe => 2"), codebook=book)
    assert planner.plan_shape(via) == planner.plan_shape(df)
    assert planner.sql(spark, "SELECT count(*) AS n FROM similarity_topk(documents => TABLE(SELECT * FROM pl_docs WHERE label < 5), queries => TABLE(pl_q), top_k => 3)", codebook=book).first().n == 3 * q.count()
    with pytest.raises(ValueError):
        planner.sql(spark, "SELECT * FROM similarity_topk(pl_docs, 3)")


def routings(df):
    text = df._jdf.queryExecution().executedPlan().toString()
    return text.count("ArrowEvalPython [route_cell("), text.count("ArrowEvalPython [route(") + text.count("ArrowEvalPython [route_cells(")


def test_each_side_is_routed_once(spark, sf01, small):
    e, q, book = small
    for options in ({}, {"filter": "label < 5"}, {"index_type": "RBQ4"}):
        assert routings(planner.similarity_topk(e, q, 5, codebook=book, nprobe=2, **options)) == (1, 1)
    assert routings(registry.queries()["level1_sql"](spark, sf01)) == (1, 1)
    # spread by segment the cells are stored first; payloads still stay where they are packed
    spread = planner.similarity_topk(e, q, 5, codebook=book, nprobe=2, layout="by_segment", segment_cap=8)
    assert routings(spread) == (0, 1) and planner.index_side_exchanges(spread) == 0


def test_radius_search_keeps_every_hit(spark, small):
    e, q, book = small
    a = route.assign(e, book, with_dist=True).cache()
    want = {(r.qid, r.id) for r in baselines.brute_force(q, e, e.count()).where("dist <= 1.1").collect()}
    for kind in ("FLAT", "IVF_FLAT"):
        index = build.cells(a, kind, params=None)
        near = search.reachable(route.expand(q, book, book.k), q, search.cell_radii(a), 1.1)
        got = search.within(near, index, 1.1, {"probes": 1000} if kind == "IVF_FLAT" else None)
        assert {(r.qid, r.id) for r in got.collect()} == want
    i, _, d, work = localindex.within(localindex.fit("FLAT", np.arange(20_000), points(20_000, 4)), points(3, 4, 9), 5.0)
    assert len(i) and (d <= 5.0).all() and work == 60_000


def test_brute_force_by_blocks_equals_numpy(spark):
    x, y = points(9000, 8), points(40, 8, 5)
    docs = frame(spark, x).repartition(3)
    q = frame(spark, y).select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    want, _ = distance.nearest(y.astype(np.float32), x.astype(np.float32), 7, "l2")
    for limit in ("10m", "-1"):
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", limit)
        got = {}
        for r in baselines.brute_force(q, docs, 7).orderBy("qid", "rank").collect():
            got.setdefault(r.qid, []).append(r.id)
        assert got == {i: w.tolist() for i, w in enumerate(want)}
    spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert baselines.brute_force(q.where("false"), docs, 3).count() == 0 == baselines.brute_force(q, docs.where("false"), 3).count()


def test_minhash_neighbours_against_brute_force(spark, sf01):
    from relvec.operators import template

    docs = table(spark, sf01, "documents")
    base = {r.doc_id: set(r.s) for r in docs.where("text is not null").select("doc_id", template.shingles().alias("s")).collect()}
    got = {(r.qid, r.id): r.dist for r in template.minhash_topk(docs, 1000).collect()}
    want = {(a, b) for a, s in base.items() for b, t in base.items() if a != b and min(len(s), len(t)) >= 0.6 * max(len(s), len(t)) and len(s & t) >= 0.6 * len(s | t)}
    assert set(got) <= want and len(set(got) & want) >= 0.9 * len(want) > 0


def test_codebook_ships_as_32_bit_floats(spark, monkeypatch):
    from relvec.operators import codebook

    book = Codebook(points(50, 16), cell_ids=np.arange(50, dtype=np.int32) + 20_000_000)
    assert book.nbytes() == book.centroids.nbytes
    shared = codebook.Shared(spark, book, limit=0)
    c, ids = shared.get()
    assert np.array_equal(c, book.centroids) and np.array_equal(ids, book.cell_ids)


def test_filters_reach_the_scan(spark, sf01, small):
    _, q, book = small
    docs = vectors.emb(spark, sf01)
    df = planner.similarity_topk(docs, q, 5, codebook=book, nprobe=2, filter="label = 3")
    text = df._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(label), EqualTo(label,3)]" in text


def test_prefilter_returns_all_that_exist(spark, small):
    e, q, book = small
    for p in ("label = 3", "id % 100 = 7", "label < 5"):
        n = e.where(p).count()
        y = measure.yields(filterorder.pre(q, e, p, book, 10, book.k), q, 10, n).first()
        assert y.min_yield == min(10, n) and y.short == 0
    assert filterorder.selectivity(e, "label < 100") == 1.0


def test_memory_is_bounded_by_the_cap(spark, sf):
    rows = vectors.skewed(spark, sf)
    book = codebook.train(vectors.line(spark, sf), 16, iters=2)
    a = route.assign(rows, book).cache()
    assert a.groupBy("cell_id").count().agg(F.max("count")).first()[0] > 1000
    for segments in ("ordered", "hashed"):
        m = build.cells(a, "FLAT", cap=100, segments=segments)
        r = m.agg(F.max("n").alias("n"), F.max("bytes").alias("b"), F.sum("n").alias("t")).first()
        assert r.n <= 100 and r.b <= 100 * 40 + 600 and r.t == a.count()
    streamed = build.stream_segments(a, 100, "RBQ4").agg(F.max("n").alias("n"), F.sum("n").alias("t")).first()
    assert streamed.n == 100 and streamed.t == a.count()
    assert build.max_cap(512) * (4 * 512 + 8) <= build.MAX_PAYLOAD


def test_bad_vectors(spark):
    df = vectors.edge(spark)
    assert {r.id for r in build.clean(df, 2).collect()} == {0, 1, 2, 3, 7, 8}
    assert {r.id for r in build.clean(df, 2, "cosine").collect()} == {0, 1, 2, 3, 8}
    with pytest.raises(Exception, match="unusable vector"):
        build.clean(df, 2, on_bad_vector="error").collect()


def test_edges_of_search(spark, small):
    e, q, book = small
    assert planner.similarity_topk(e.where("false"), q, 5, codebook=book, nprobe=2).count() == 0
    assert planner.similarity_topk(e, q.where("false"), 5, codebook=book, nprobe=2).count() == 0
    assert planner.similarity_topk(e.limit(3), q, 50, codebook=book, nprobe=book.k).groupBy("qid").count().where("count <> 3").count() == 0
    assert planner.similarity_topk(e, q, 3, nprobe=3).count() == 3 * q.count()
    with pytest.raises(ValueError):
        planner.similarity_topk(e, q, 0, codebook=book)


def test_stored_index(spark, small):
    e, q, book = small
    planner.pre_build(e.where("id % 3 <> 0"), "t_idx", book, cap=20, buckets=4)
    assert "t_idx" in store.listing(spark) and store.manifest(spark, "t_idx")["codebook_version"] == book.version
    more = build.cells(route.assign(e.where("id % 3 = 0").select("id", "vec"), book), cap=20, version=book.version)
    store.append(more, "t_idx", book)
    a = planner.similarity_topk(e, q, 5, codebook=book, nprobe=4, index_table="t_idx")
    b = planner.similarity_topk(e, q, 5, codebook=book, nprobe=4)
    rows = lambda df: sorted(map(tuple, df.select("qid", "id", F.round("dist", 9)).collect()))
    assert rows(a) == rows(b)
    other = Codebook(book.centroids + 1, cell_ids=book.cell_ids)
    with pytest.raises(ValueError, match="built with codebook"):
        store.read(spark, "t_idx", other)
    cells = route.expand(q.limit(1), book, 2)
    assert store.read(spark, "t_idx", book, cells).select("cell_id").distinct().count() <= 2
    store.drop(spark, "t_idx")
    assert "t_idx" not in store.listing(spark)


def test_measures(spark):
    truth = spark.createDataFrame([(1, i, float(i), i) for i in range(1, 5)] + [(2, i, float(i), i) for i in range(1, 5)], "qid long, id long, dist double, rank int")
    result = spark.createDataFrame([(1, 1, 1.0, 1), (1, 9, 4.0, 2), (2, 3, 3.0, 1)], "qid long, id long, dist double, rank int")
    assert measure.recall_value(result, truth, 4) == 0.25
    t = measure.recall_ties(result, truth, 4).first()
    assert t.recall == 0.25 and t.tie_recall == 0.375 and t.tie_share == 1.0
    low, high = measure.binomial_ci(0.983, 2931)
    assert abs(low - 0.978) < 1e-3 and abs(high - 0.988) < 1e-3
    queries = spark.createDataFrame([(1,), (2,), (3,)], "qid long")
    y = measure.yields(result, queries, 2).first()
    assert y.mean_yield == 1.0 and y.min_yield == 0 and y.short == 2
    losses = [r.loss for r in measure.attribution(spark, [("a", 1.0), ("b", 0.969), ("c", 0.959)]).orderBy("step").collect()]
    assert losses == pytest.approx([0, 3.1, 1.0])
    assert measure.scaling(spark, [(10.0, 1.0), (100.0, 3.0), (1000.0, 9.0)]).first()[0] == pytest.approx(np.log10(3))
    assert measure.sql_complexity(planner.LEVEL2_SQL)["blocks"] < measure.sql_complexity(planner.LEVEL1_SQL)["blocks"]
    with measure.observe(spark) as run:
        spark.range(1000).repartition(4).count()
    assert run.total("shuffle_write") > 0 and measure.breakdown(spark, run).count() == len(run.stages)


def test_closed_forms():
    assert cost.work_reduction(100_000, 50) == 2000 and cost.fanout(100, 10)["shards"] == 10
    net = cost.network(100, 100_000, 512, 700_000, 50, n=700_000_000)
    assert net["codebook_once"] == 204_800_000 and net["corpus_shuffle"] / net["codebook_once"] == 7000 and net["index"] == 0
    assert cost.segment_overhead("HNSW", 4_700_000, 10_000, 10)["segments"] == 470
    a = cost.advise(5, 10, 12, 5)
    assert a["mode"] == "prebuilt" and a["break_even"] == pytest.approx(2.4) and cost.advise(2, 10, 12, 5)["mode"] == "on_the_fly"
    assert cost.amortised(100, 1, 50) == 3


def test_hashed_words(spark):
    import hashlib

    df = spark.createDataFrame([(1, "Der Hund, der Hund!"), (2, ""), (3, None), (None, "x"), (4, "é_1")], "doc_id long, text string")
    got = {r.id: np.array(r.vec) for r in vectors.hash_words(df, "doc_id", "text", 16).collect()}
    assert set(got) == {1, 4}
    want = np.zeros(16)
    for w in ("der", "hund", "der", "hund"):
        h = int(hashlib.md5(w.encode()).hexdigest()[:8], 16)
        want[h % 16] += 1 if (h // 16) % 2 == 0 else -1
    assert np.allclose(got[1], want / np.linalg.norm(want), atol=1e-6)


def test_vector_files(spark, tmp_path):
    x = points(250, 6)
    vecfiles.write(frame(spark, x), str(tmp_path), files=3)
    got = {r.id: r.vec for r in vecfiles.read(spark, str(tmp_path), records=40).collect()}
    assert len(got) == 250 and all(np.allclose(got[i], x[i]) for i in range(250))
    vecfiles.write(frame(spark, np.rint(x)), str(tmp_path / "i"), "ivecs")
    assert np.allclose([r.vec for r in vecfiles.read(spark, str(tmp_path / "i"), "ivecs").orderBy("id").collect()], np.rint(x))


def test_number_rows(spark):
    df = spark.range(500).select((F.col("id") * 7919 % 501).alias("k"))
    got = [r.k for r in vectors.number_rows(df, ["k"], 8).orderBy("id").collect()]
    assert got == sorted(got) and vectors.number_rows(df, ["k"], 8).agg(F.max("id")).first()[0] == 499


def test_rbq_estimates_are_unbiased_enough():
    x, q = points(300, 64, 3), points(20, 64, 4)
    exact = distance.block(q, x, "l2")
    err = []
    for b in (1, 4, 8):
        meta, data = arrays.load(localindex.fit(f"RBQ{b}", np.arange(300), x))
        err.append(np.abs(localindex.rbq_estimates(meta, data, q.astype(float)) - exact).mean())
    assert err[0] > err[1] > err[2] and err[2] < 0.02 * exact.mean()
    same = np.repeat(points(1, 8), 4, axis=0)
    _, d, _ = localindex.search(localindex.fit("RBQ4", np.arange(4), same), same[:1], 4)
    assert np.allclose(d, 0, atol=1e-3)


def test_arrow_matrix_reads_binary():
    x = np.arange(6, dtype="<f4").reshape(2, 3)
    assert np.array_equal(arrays.matrix(pa.array([r.tobytes() for r in x], pa.binary())), x)


def test_within_and_self_join(spark, small):
    e, q, book = small
    index = build.cells(route.assign(e, book))
    hits = search.within(route.expand(q, book, book.k), index, 1.0).collect()
    full = baselines.brute_force(q, e, e.count()).where("dist <= 1.0").collect()
    assert {(r.qid, r.id) for r in hits} == {(r.qid, r.id) for r in full}


def test_every_embedding_is_a_query(spark, sf):
    q = registry.queries()
    ids = {r.id for r in vectors.emb(spark, sf).collect()}
    assert {r.qid for r in entry.entry(spark).collect()} == ids
    for name in ("w2_candidates", "exact_knn_l2", "search_sq8", "similarity_topk"):
        assert {r.qid for r in q[name](spark, sf).collect()} == ids
    pairs = q["op_self_pairs"](spark, sf)
    assert pairs.where("a % 10 <> 0 and b % 10 <> 0").count() > 0


def test_probe_count_is_chosen_by_recall(spark, sf):
    q = registry.queries()
    # the searches return each query itself, so nine of their ten are neighbours
    truth = {(r.qid, r.id) for r in q["exact_knn_l2"](spark, sf).where("rank <= 9").collect()}
    found = {(r.qid, r.id) for r in q["search_sq8"](spark, sf).collect()}
    recall = len(truth & found) / len(truth)
    print("recall", recall)
    assert recall >= 0.9


def test_late_events_are_dropped(spark, tmp_path):
    """The watermark follows the newest event less an hour; what comes older than it afterwards is in no window."""
    from relvec.streaming import live

    day = 1_700_006_400
    schema = "event_id long, ts timestamp, event_type string, value double"

    def put(i, rows):
        made = spark.createDataFrame(rows, "event_id long, s long, event_type string, value double")
        made.select("event_id", F.timestamp_seconds("s").alias("ts"), "event_type", "value").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))

    (tmp_path / "in").mkdir()
    source = live.replay(spark, str(tmp_path / "in"), spark.createDataFrame([], schema).schema)
    run = lambda: live.windowed_rates(source).writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start().awaitTermination()
    put(0, [(1, day + 60, "a", 1.0), (2, day + 5 * 3600, "a", 1.0)])
    run()
    put(1, [(3, day + 120, "a", 1.0), (4, day + 5 * 3600 - 1800, "a", 1.0), (5, day + 12 * 3600, "a", 1.0)])
    run()
    put(2, [(6, day + 13 * 3600, "a", 1.0)])
    run()
    got = {r.s: r.n for r in spark.read.parquet(str(tmp_path / "out")).select(F.unix_seconds("start").alias("s"), "n").collect()}
    # event 3 came four hours late and is gone; event 4 was within the hour
    assert got == {day: 1, day + 4 * 3600: 1, day + 5 * 3600: 1}


def test_ablations_at_their_edges(spark, small):
    from relvec.operators import ablation

    e, q, book = small
    a, x = route.assign(e, book), route.expand(q, book, 2)
    assert ablation.cogrouped_search(a.where("false"), x, book, 3).count() == 0 == ablation.cogrouped_search(a, x.where("false"), book, 3).count()
    assert ablation.assign_pandas(e.where("false"), book).count() == 0


@pytest.mark.parametrize("metric", distance.METRICS)
def test_ties_go_by_label_however_many(metric):
    rng = np.random.default_rng(4)
    x = np.repeat(rng.normal(size=(30, 8)), 50, 0).astype(np.float32)
    labels, q = rng.permutation(len(x)), x[::9]
    i, d = distance.nearest(q, x, 10, metric, labels, row_tile=64, col_tile=300)
    all_ = np.round(distance.rows(q, np.broadcast_to(x, (len(q), *x.shape)), metric), 12)
    want = np.lexsort((np.broadcast_to(labels, all_.shape), all_), axis=1)[:, :10]
    assert (i == want).all() and (d == np.take_along_axis(all_, want, 1)).all()


def test_cross_joins_meet_blocks_not_rows(spark, sf01):
    q = registry.queries()
    for name in ("exact_knn_join", "op_join_theta"):
        plan = q[name](spark, sf01)._jdf.queryExecution().executedPlan().toString()
        assert "MapInArrow" in plan and "qvecs" in plan and "aggregate(zip_with" not in plan


def test_count_within_equals_rows(spark, monkeypatch):
    monkeypatch.setattr(baselines, "BLOCK_ROWS", 64)
    rng = np.random.default_rng(2)
    x = np.concatenate([rng.normal(size=(150, 6)), np.zeros((30, 6)), np.eye(6) * 1.5, [[np.nan] * 6]]).astype(np.float32)
    df = frame(spark, x)
    got = {r.qid: (r.n, r.nearest) for r in baselines.count_within(df.select(F.col("id").alias("qid"), F.col("vec").alias("qvec")), df, 1.5).collect()}
    d = np.round(distance.rows(x, np.broadcast_to(x, (len(x), *x.shape)), "l2"), 12)
    near = d < 1.5  # those at 1.5 stay out
    assert got == {i: (int(near[i].sum()), float(np.nanmin(d[i]))) for i in range(len(x)) if near[i].any()}


def test_brute_force_hands_on_in_parts(spark, monkeypatch):
    monkeypatch.setattr(baselines, "BLOCK_ROWS", 32)
    monkeypatch.setattr(baselines, "HELD_BYTES", 3000)
    x = np.repeat(points(60, 4), 5, 0)
    df = frame(spark, x)
    got = {(r.qid, r["rank"]): r.id for r in baselines.brute_force(df.select(F.col("id").alias("qid"), F.col("vec").alias("qvec")), df, 12).collect()}
    i, _ = distance.nearest(x, x, 12, "l2")
    assert got == {(a, b + 1): int(i[a, b]) for a in range(len(x)) for b in range(12)}


def test_recall_of_every_probe_count_is_that_of_the_search(spark, sf):
    b = experiments.Bench(spark, vectors.emb(spark, sf).where("id < 300"), vectors.emb_queries(spark, sf).where("qid < 90"), 12, k=20, iters=2)
    got = {(r.config, r.metric): r.value for r in experiments._recall_of_every_probe_count(b, 1, 10, 20).collect()}
    assert set(got) == {(f"nprobe={p}", f"recall_at_{k}") for p in range(1, 13) for k in (1, 10, 20)}
    index, _ = b.index("FLAT")
    for p in (1, 5, 12):
        found, _ = b.search(index, 20, p)
        for m, v in b.recall(found, b.truth, 1, 10, 20).items():
            assert abs(got[f"nprobe={p}", m] - v) < 1e-9


def test_selectivity_asks_with_every_fiftieth_line(spark, sf):
    b = experiments._lines(spark, sf, 16)
    want = {r.id for r in b.docs.where("id % 50 = 0").select("id").collect()}
    assert {r.qid for r in b.queries.collect()} == want and len(want) == -(-b.n // 50) > 10


def test_scaling_measures_recall_and_probes_all_cells(spark, sf, monkeypatch):
    few = vectors.emb(spark, sf).where("id < 80")
    monkeypatch.setattr(vectors, "emb", lambda spark, sf: few)
    got = {(r.config, r.metric): r.value for r in experiments.e9_scaling(spark, sf).collect()}
    for n in (80, 320, 1280):
        assert got[f"FLAT n={n}", "all_cells_recall"] == 1.0
        assert got[f"FLAT n={n}", "stored_recall"] == got[f"FLAT n={n}", "on_the_fly_recall"] > 0
        assert got[f"RBQ4 n={n}", "all_cells_recall"] >= 0.8
    assert ("FLAT all cells", "exponent") in got


def test_content_search_keeps_rows_sparse(spark, sf, monkeypatch):
    plan = retrieval.w4_content(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "vec#" not in plan and "qval" in plan
    monkeypatch.setattr(baselines, "SPARSE_ROWS", 16)
    d = vectors.pages(spark, sf, 512, sparse=True)
    d = d.unionByName(d.withColumn("id", F.col("id") + 1000)).unionByName(d.withColumn("id", F.col("id") + 2000))  # ties
    wide = vectors.pages(spark, sf, 512).select("id", "vec")
    rows = [(r.id + m, r.vec) for r in wide.collect() for m in (0, 1000, 2000)]
    ids, x = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], np.float32)
    i, dist = distance.nearest(x, x, 10, "cosine", ids)
    want = {(int(ids[a]), b + 1): (int(ids[i[a, b]]), round(dist[a, b], 9)) for a in range(len(ids)) for b in range(10)}
    got = {(r.qid, r["rank"]): (r.id, round(r.dist, 9)) for r in baselines.sparse_cosine(d, d, 10, 512).collect()}
    assert got.keys() == want.keys() and sum(got[a] != want[a] for a in want) <= len(want) // 100  # near ties by rounding


def test_segments_of_a_cell_side_by_side_equal_one_by_one():
    rng = np.random.default_rng(5)
    x = rng.normal(size=(300, 16)).astype(np.float32)
    x[40] = x[7]
    for metric in ("l2", "cosine"):
        for kind in ("FLAT", "SQ8", "RBQ1", "RBQ4", "IVF_FLAT"):
            parts = [localindex.fit(kind, np.arange(a, min(a + 16, 300)), x[a : a + 16], metric) for a in range(0, 300, 16)]
            i, d, work = localindex.search_side_by_side(parts, x[:50].astype(float), 20)
            each = [localindex.search(p, x[:50].astype(float), 20) for p in parts]
            ids, far = np.concatenate([e[0] for e in each], 1), np.concatenate([e[1] for e in each], 1)
            order = np.lexsort((ids, far, ids < 0), axis=1)[:, :20]
            assert (i == np.take_along_axis(ids, order, 1)).all() and np.allclose(d, np.take_along_axis(far, order, 1), atol=2e-12), (metric, kind)
            assert work == sum(e[2] for e in each)


def test_control_in_one_process_is_no_work_of_the_driver(spark, sf, monkeypatch):
    docs, queries = vectors.emb(spark, sf).select("id", "vec"), vectors.emb_queries(spark, sf)
    book = codebook.train(docs, 8, iters=2)
    rows = docs.orderBy("id").collect()
    mono = baselines.Monolith(book, "RBQ4").fit(np.array([r.id for r in rows]), np.array([r.vec for r in rows], np.float32))
    i, _ = mono.search(np.array([r.vec for r in rows], np.float32), 5, 3)
    got = baselines.one_process(queries, docs, book, ("FLAT", "RBQ4"), 5, 3).where("kind = 'RBQ4'").collect()
    assert {(r.qid, r.rank): r.id for r in got} == {(r.id, k + 1): int(a) for r, found in zip(rows, i, strict=True) for k, a in enumerate(found) if a >= 0}

    class NotHere(baselines.Monolith):
        def __init__(self, *a, **b):
            raise AssertionError("the driver fits or searches")

    monkeypatch.setattr(baselines, "Monolith", NotHere)
    monkeypatch.setattr(baselines, "one_process", lambda q, d, *a: q.sparkSession.createDataFrame([("FLAT", 0, 0, 0.0, 1)], "kind string, qid long, id long, dist double, rank int"))
    assert experiments.e4_dist_vs_mono(spark, sf).count() == 18


def test_routing_experiment_routes_a_block_once_and_asks_for_no_more_than_it_reads(spark, sf, monkeypatch):
    rng = np.random.default_rng(2)
    book, x = Codebook(rng.normal(size=(200, 8))), rng.normal(size=(50, 8))
    router = route.Router(book, "graph", ef_search=32)
    cells, _, work = router.counted(x, 8)
    assert (cells == router(x, 8)[0]).all() and work == router.extra.search(x, 8, 32)[2] > 0

    asked, exact = [], baselines.brute_force
    monkeypatch.setattr(baselines, "brute_force", lambda q, d, k, *a: asked.append(k) or exact(q, d, k, *a))
    rows = {(r.config, r.metric): r.value for r in experiments.r_graph_routing(spark, sf).collect()}
    assert asked == [10] and len(rows) == 10
    assert rows["exact", "cells_found"] == 1.0 and 0 < rows["graph", "distances_share"] < 1


def test_codebook_trials_route_the_corpus_once(spark, sf, monkeypatch):
    routed, assign = [], route.assign
    monkeypatch.setattr(route, "assign", lambda df, book, *a, **b: routed.append(book.version) or assign(df, book, *a, **b))
    monkeypatch.setattr(codebook, "train_mllib", lambda df, k, iters: codebook.train(df, k, iters=1))
    full = vectors.expanded
    monkeypatch.setattr(vectors, "expanded", lambda s, folder, copies: full(s, folder, 1))
    rows = experiments.e_codebook_quality(spark, sf).collect()
    assert len(rows) == 24 and all(r.value > 0 for r in rows)
    assert len(routed) <= 13  # twelve trials, and the upper level of the tree


def test_experiments_bound_batches_but_raise_no_lower_bound(spark):
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(name)
    try:
        for given, kept in (("64m", str(8 << 20)), ("1m", "1m")):
            spark.conf.set(name, given)
            experiments._small_batches(spark)
            assert spark.conf.get(name).rstrip("b") == kept
    finally:
        spark.conf.set(name, before)


def test_queries_packed_by_batch_find_what_expanded_probes_find(spark, sf):
    d, q = vectors.docs(spark, sf, 64).select("id", "vec"), vectors.bench_queries(spark, sf, 64)
    book = codebook.train(d, 8, "cosine", iters=2)
    index = build.cells(route.assign(d, book), "FLAT", "cosine", 10).cache()
    expanded = route.expand(q, book, 3)
    key = lambda df: {(r.qid, r["rank"]): (r.id, r.dist) for r in df.collect()}
    want = key(search.merge_topk(search.probe(expanded, index, 10), 10))
    blocks = search.routed_blocks(q, book, 3)
    assert key(search.merge_topk(search.probe_blocks(blocks, index, 10), 10)) == want
    hits = search.probe(expanded, index, 10, explain_hits=True)
    sizes = blocks.groupBy("cell_id").agg(F.sum("m").alias("m"))
    assert abs(measure.work_of_cells(sizes, index, q).first()[0] - measure.work(hits, q).first()[0]) < 1e-9


def test_sparse_rows_are_trained_routed_and_searched_as_full_ones(spark, sf, monkeypatch):
    monkeypatch.setattr(baselines, "SPARSE_ROWS", 16)
    thin, full = vectors.pages(spark, sf, 512, sparse=True), vectors.pages(spark, sf, 512).select("id", "vec")
    book, same = codebook.train(thin, 8, "cosine", iters=3, dim=512), codebook.train(full, 8, "cosine", iters=3)
    assert np.allclose(book.centroids, same.centroids, atol=1e-6) and (book.counts == same.counts).all()
    index = baselines.sparse_cells(thin, book, 512).cache()
    sizes = {r.cell_id: r.n for r in index.groupBy("cell_id").agg(F.sum("n").alias("n")).collect()}
    assert sizes == {r.cell_id: r.n for r in route.assign(full, book).groupBy("cell_id").agg(F.count("*").alias("n")).collect()} and max(r.n for r in index.collect()) <= 16
    q = full.select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    dist = lambda df: {(r.qid, r["rank"]): round(r.dist, 9) for r in df.collect()}
    for p in (2, 8):
        got = search.merge_topk(baselines.sparse_probe(thin, index, book, 10, 512, p), 10)
        assert dist(got) == dist(search.run(q, build.cells(route.assign(full, book), "FLAT", "cosine"), book, 10, p))
        work = measure.work(search.probe(route.expand(q, book, p), build.cells(route.assign(full, book), "FLAT", "cosine"), 10, explain_hits=True), q)
        assert abs(baselines.sparse_work(thin, index, book, 512, p).first()[0] - work.first()[0]) < 1e-9


def test_applied_workloads_store_no_repeated_or_wide_vectors(spark, sf, monkeypatch):
    kept, real = [], experiments.stored
    monkeypatch.setattr(experiments, "stored", lambda df, name="stage": kept.append((name, df.columns)) or real(df, name))
    few = vectors.emb(spark, sf).where("id < 40")
    monkeypatch.setattr(vectors, "emb", lambda spark, sf: few)
    got = {(r.config, r.metric): r.value for r in experiments.e8_workloads(spark, sf).collect()}
    assert len(got) == 22 and all(got[c, "recall"] > 0.9 and 0 < got[c, "work_saved"] < 1 for c in ("candidates", "near-duplicates", "content", "entities"))
    assert not any({"probe_rank", "scanned"} & set(c) for _, c in kept)
    assert [("pos" in c, "vec" in c) for n, c in kept if n == "e8"] == [(False, True), (False, True), (True, False), (False, True)]
