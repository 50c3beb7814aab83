"""WARC assembly, reply trees, collision counting, cover trees and the pipeline against brute force and SQL."""

import math
import random

import numpy as np
import pytest
from oracle import same
from pyspark.sql import functions as F

import corpus_pipeline
from relvec.llm import bpe, collisions, covertree, queries, replies, simhash, warc
from relvec.session import table

RECORDS = "record_id string, record_type string, concurrent_to array<string>, target_uri string, record_date timestamp, headers map<string,string>, payload binary, page string"


# WARC


def test_warc_facts_equal_sql(spark, sf01):
    assert same(queries.warc_capture_facts(spark, sf01), sf01, queries.WARC_SQL) == 250


def test_warc_nested_rows_equal_brute_force(spark, sf):
    records = warc.records_of_pages(table(spark, sf, "pages")).collect()
    near = {r.record_id: set(r.concurrent_to) for r in records}
    for a, bs in list(near.items()):
        for b in bs:
            near[b].add(a)
    by = {r.record_id: r for r in records}
    rank = {"response": 0, "request": 1, "metadata": 2}
    seen, want = set(), {}
    for start in by:
        if start in seen:
            continue
        group, todo = set(), [start]
        while todo:
            x = todo.pop()
            if x not in group:
                group.add(x)
                todo.extend(near[x])
        seen |= group
        key = min(group, key=lambda i: (rank[by[i].record_type], i))
        want[key] = {t: [(by[i].record_id, by[i].payload, by[i].headers) for i in group if by[i].record_type == t] for t in rank}
    got = {r.capture_id: {t: [(x.record_id, x.payload, x.headers) for x in r[t]] for t in rank} for r in warc.assemble(warc.records_of_pages(table(spark, sf, "pages"))).collect()}
    assert got == want


def test_warc_odd_records(spark):
    d = None
    rows = [
        ("r1", "response", None, "u", d, None, b"x", "p"), ("r1", "response", None, "u", d, None, b"x", "p"), ("q1", "request", ["r1", "nowhere", None], "u", d, {"a": "b"}, None, "p"),
        ("m1", "metadata", ["q1"], None, d, None, b"", "p"), ("m2", "metadata", ["m1"], None, d, None, b"", "p"), ("lone", "request", [], "v", d, None, b"", "p"),
        (None, "metadata", ["r1"], "u", d, None, b"n", "p"), (None, "metadata", ["gone"], "u", d, None, b"n", "p"), ("t", None, ["t"], None, d, None, None, "p"),
    ]
    got = {r.capture_id: r for r in warc.assemble(spark.createDataFrame(rows, RECORDS)).collect()}
    assert set(got) == {"r1", "lone", "t"}
    assert [x.record_id for x in got["r1"].request] == ["q1"] and len(got["r1"].response) == 1 and len(got["r1"].metadata) == 3
    assert got["lone"].response == [] and got["lone"].target_uri == "v" and len(got["t"].other) == 1
    assert warc.assemble(spark.createDataFrame([], RECORDS)).count() == 0


# reply trees


def test_reply_trees_equal_sql(spark, sf01):
    assert same(queries.op4_reply_trees(spark, sf01), sf01, replies.SQL) > 50


def test_branching_trees_equal_brute_force(spark):
    rng = random.Random(4)
    rows = []
    for i in range(300):
        parent = None if i % 30 == 0 else str(rng.randrange(i - i % 30, i))
        rows.append((str(i), parent, rng.choice(["user", "assistant"]), f"text {i}", rng.choice([None, 1.0, 2.0, 2.0])))
    kids = {}
    for r in rows:
        kids.setdefault(r[1], []).append(r[0])
    by = {r[0]: r for r in rows}
    want = set()
    for root in kids[None]:
        branches = []
        for leaf in (x for x in by if x not in kids):
            path, at = [], leaf
            while at is not None:
                path.append(at)
                at = by[at][1]
            if path[-1] == root:
                s = [by[x][4] for x in path if by[x][4] is not None]
                text = "".join(f"<|{by[x][2]}|>\n{by[x][3]}\n" for x in path[::-1])
                branches.append((-(sum(s) / len(s) if s else 0.0), leaf, len(path), text))
        for k, (s, leaf, n, text) in enumerate(sorted(branches)[:2], 1):
            want.add((root, leaf, k, round(-s, 9), n, text))
    df = spark.createDataFrame(rows, "message_id string, parent_id string, role string, text string, score double").withColumn("up", F.lit(1))
    got = {(r.root, r.leaf, r.branch_rank, round(r.branch_score, 9), r.n_messages, r.conversation) for r in replies.format_trees(df, 2).collect()}
    assert got == want


def test_reply_odd_rows(spark):
    rows = [
        ("a", None, "user", "hi", None), ("b", "a", None, None, 1.0), ("b", "a", None, None, 1.0), ("c", "gone", "user", "", None), (None, "a", "user", "x", 1.0),
        ("x", "y", "user", "1", 1.0), ("y", "x", "user", "2", 1.0), ("z", "x", "user", "3", 1.0), ("self", "self", "user", "4", 1.0),
    ]
    df = spark.createDataFrame(rows, "message_id string, parent_id string, role string, text string, score double").withColumn("leaf", F.lit("clash"))
    got = {r.root: r.conversation for r in replies.format_trees(df).collect()}
    assert got == {"a": "<|user|>\nhi\n<|unknown|>\n\n", "c": "<|user|>\n\n"}
    assert replies.format_trees(df.where("false")).count() == 0


def test_long_chain(spark):
    rows = [(f"{i:04d}", f"{i - 1:04d}" if i else None, "user", str(i), None) for i in range(500)]
    (got,) = replies.format_trees(spark.createDataFrame(rows, "message_id string, parent_id string, role string, text string, score double")).collect()
    assert got.n_messages == 500 and got.conversation == "".join(f"<|user|>\n{i}\n" for i in range(500))


# vectors


def clustered(n, d, seed, copies=0.3):
    rng = np.random.default_rng(seed)
    x = rng.standard_normal((n, d))
    c = rng.random(n) < copies
    x[c] = x[rng.integers(0, n, c.sum())] + 0.05 * rng.standard_normal((c.sum(), d))
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def vectors(spark, x):
    return spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>").withColumn("id", F.lit(0)).withColumn("node", F.lit(0))


@pytest.mark.parametrize("block", [300, 8192])
def test_collision_pairs_recall(spark, block):
    x = clustered(1500, 32, 1)
    got = {(r.vec_id, r.near_vec_id): r.cosine for r in collisions.near_pairs(vectors(spark, x), block=block).collect()}
    s = x @ x.T
    truth = {(a, b) for a, b in zip(*np.nonzero(np.triu(s >= 0.95, 1)))}
    assert set(got) <= truth and len(set(got) & truth) >= 0.9 * len(truth) and len(truth) > 200
    assert all(abs(s[p] - c) < 1e-9 for p, c in got.items())


def test_collision_counts_equal_brute_force():
    rng = np.random.default_rng(2)
    a, b, g = rng.standard_normal((60, 8)), rng.standard_normal((70, 8)), rng.standard_normal((8, 20))
    count = (np.abs((a @ g)[:, None] - (b @ g)[None]) <= 0.6).sum(2)
    i, j = collisions.count_block(a, b, 0.6, 7, False, g)
    assert {*zip(i, j)} == {*zip(*np.nonzero(count >= 7))}
    tail = collisions.binomial_tail(10, 0.3)
    assert tail[0] == pytest.approx(1) and tail[4] == pytest.approx(sum(math.comb(10, k) * 0.3**k * 0.7 ** (10 - k) for k in range(4, 11)))


def classes(x, least=0.95):
    """{row: (least row of its class, links)} by comparing all pairs."""
    near = x @ x.T >= least
    np.fill_diagonal(near, False)
    label = np.arange(len(x))
    while True:
        low = np.array([min([label[i], *label[near[i]]]) for i in range(len(x))])
        if (low == label).all():
            return {i: (int(label[i]), int(near[i].sum())) for i in range(len(x))}
        label = low


@pytest.mark.parametrize("block", [100, 8192])
def test_near_classes_lose_no_link(spark, block):
    x = clustered(1200, 32, 1)
    x[:300] = x[0] + 0.03 * np.random.default_rng(4).standard_normal((300, 32))  # a class of many versions, many at the limit
    x[300:400] = x[5]  # and copies
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    got = collisions.near_classes(vectors(spark, x), block=block).collect()
    want = classes(x)
    assert len(got) == len(x) and {r.vec_id: (r.class_id, r.links) for r in got} == want
    assert sum(n for _, n in want.values()) > 20 * len(x)


def test_near_classes_odd_rows(spark):
    rows = [(1, [1.0, 0.0]), (2, [1.0, 0.0]), (2, [1.0, 0.0]), (3, [0.0, 1.0]), (4, None), (5, []), (6, [0.0, 0.0]), (7, [float("nan"), 1.0]), (8, [1.0]), (None, [1.0, 0.0]), (9, [1.0, None])]
    for kind in ("double", "float"):
        df = spark.createDataFrame(rows, f"vec_id long, embedding array<{kind}>").withColumn("links", F.lit(1))
        got = {r.vec_id: (r.class_id, r.links) for r in collisions.near_classes(df).collect()}
        assert got == {1: (1, 1), 2: (1, 1)} | {i: (i, 0) for i in range(3, 10)}
        assert collisions.near_classes(df.where("false")).count() == 0 and collisions.near_classes(df.where("vec_id = 4")).count() == 1


def test_embedding_pairs_sql(spark, sf01):
    assert same(queries.op3_embedding_pairs(spark, sf01), sf01, queries.PAIRS_SQL) == 500


@pytest.mark.parametrize("group,leaf", [(200, 16), (4096, 128)])
def test_cover_tree_equals_brute_force(spark, group, leaf):
    x = clustered(900, 6, 3)
    x[10] = x[11] = x[12]
    got = {}
    for r in covertree.topk(vectors(spark, x), 5, group=group, leaf=leaf).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    s = np.round(x @ x.T, 9)
    np.fill_diagonal(s, -9)
    for i in range(len(x)):
        order = np.lexsort((np.arange(len(x)), -s[i]))[:5]
        assert [v for _, v, _ in sorted(got[i])] == order.tolist()


def test_cover_tree_prunes_clustered_data():
    rng = np.random.default_rng(5)
    centers = rng.standard_normal((30, 16)) * 3
    x = np.repeat(centers, 100, axis=0) + 0.02 * rng.standard_normal((3000, 16))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    order, tree, radius = covertree.build_tree(x, 32)
    v, ids = np.ascontiguousarray(x[order]), np.ascontiguousarray(order.astype(np.int64))
    side = covertree.Side(ids.tobytes(), v.tobytes(), np.concatenate([tree.astype(float), radius[:, None]], axis=1).tobytes(), len(x))
    for i, (a, b, c, n, mid) in enumerate(side.spans):
        assert np.linalg.norm(side.x[a:b] - side.x[mid], axis=1).max() <= radius[i] + 1e-12
        if n:
            assert side.spans[c][0] == a and side.spans[c + n - 1][1] == b
    assert covertree.dual_search(side, side, covertree.Best(len(x), 5)) < 0.2 * len(x) ** 2


def test_top_k_sql(spark, sf01):
    assert same(queries.op10_cover_topk(spark, sf01), sf01, queries.COVER_SQL) == 100


def shuffled(spark):
    """Bytes written for exchanges so far."""
    bus = spark.sparkContext._jsc.sc()
    bus.listenerBus().waitUntilEmpty(30_000)
    found = bus.statusStore().executorList(False)
    return sum(found.apply(i).totalShuffleWrite() for i in range(found.size()))


def test_cover_tree_moves_vectors_once(spark):
    """Without structure every pair of nodes is searched, and yet what moves is a few times the vectors."""
    x = np.random.default_rng(9).standard_normal((6000, 64)).astype(np.float32)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    before = shuffled(spark)
    got = {(r.query_id, r["rank"]): r.vec_id for r in covertree.topk(df, 5, group=100, every=50).collect()}
    moved = shuffled(spark) - before
    assert x.nbytes < moved < 4 * x.nbytes, moved / x.nbytes
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    s = np.round(u[::50] @ u.T, 9)
    s[np.arange(len(s)), np.arange(0, 6000, 50)] = -9
    assert len(got) == 5 * len(s)
    for i, row in enumerate(s):
        assert [got[i * 50, r] for r in range(1, 6)] == np.lexsort((np.arange(6000), -row))[:5].tolist()


def test_vector_odd_rows(spark):
    rows = [(1, [1.0, 0.0]), (2, [1.0, 0.0]), (2, [1.0, 0.0]), (3, [0.0, 1.0]), (4, None), (5, []), (6, [0.0, 0.0]), (7, [float("nan"), 1.0]), (8, [1.0]), (None, [1.0, 0.0]), (9, [1.0, None])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("v", F.lit(1)).withColumn("q", F.lit(1))
    assert [(r.vec_id, r.near_vec_id) for r in collisions.near_pairs(df).collect()] == [(1, 2)]
    top = {(r.query_id, r["rank"]): r.vec_id for r in covertree.topk(df, 2).collect()}
    assert top == {(1, 1): 2, (1, 2): 3, (2, 1): 1, (2, 2): 3, (3, 1): 1, (3, 2): 2}
    assert collisions.near_pairs(df.where("false")).count() == 0 and covertree.topk(df.where("false")).count() == 0


# pipeline


def test_pipeline_stages(spark, sf01):
    docs = table(spark, sf01, "documents")
    at = docs
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, at, sf01)
        if name != "bpe":
            assert out.columns == corpus_pipeline.COLUMNS and out.dtypes == docs.dtypes
        at = spark.createDataFrame(out.collect(), out.schema)
        kept[name] = at
    assert kept["toxicity"].count() < docs.count()
    assert simhash.duplicate_edges(kept["simhash_near_dedup"]).count() <= 1
    assert kept["secret_scans"].count() == kept["simhash_near_dedup"].count()
    # every block of the mix is a run of the text of its source
    for r in kept["bpe"].collect():
        assert r.token_ids == bpe.encode_piece(bpe.VOCABULARY, r.text.encode()) and len(r.text) == r.n_chars


def test_pipeline_run_is_repeatable(spark, sf):
    a, b = (sorted(map(tuple, corpus_pipeline.run(spark, sf).select("doc_id", "n_chars").collect())) for _ in range(2))
    assert a == b and a
