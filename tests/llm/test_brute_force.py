"""Registered queries and the pipeline against plain restatements, and models on documents they were not trained on."""

import os
import random
import sys
from collections import Counter

import brute
import pytest
from pyspark.sql import functions as F
from test_text_operators import odd_docs, toxic_corpus

import corpus_pipeline
from relvec.llm import queries, replies, secrets, simhash, textops, toxicity
from relvec.session import table

COLUMNS = corpus_pipeline.COLUMNS


@pytest.fixture(scope="module")
def docs(spark, sf):
    return table(spark, sf, "documents")


@pytest.fixture(scope="module")
def model(spark, sf, docs):
    return toxicity.train(docs, table(spark, sf, "labels"))


def test_op1_equals_brute_force(spark, sf01):
    docs = table(spark, sf01, "documents")
    pair = secrets.train(secrets.labelled_samples(docs, table(spark, sf01, "labels"), table(spark, sf01, "benchmark")))
    got = Counter((r.doc_id, r.start, r.end) for r in queries.op1_secret_scan(spark, sf01).collect())
    want = Counter((r.doc_id, a, b) for r in docs.collect() for a, b in brute.secret_spans(pair, r.text))
    assert got == want and got


def test_op9_equals_brute_force(spark, sf, docs, model):
    got = {r.doc_id: r for r in queries.op9_toxic_spans(spark, sf).collect()}
    text = {r.doc_id: r.text for r in docs.collect()}
    assert set(got) == set(text)
    for i, t in text.items():
        want = brute.toxic_score(model, t)
        assert got[i].score == pytest.approx(want, abs=1e-6)
        assert got[i].rejected == (got[i].score >= model.threshold)
        hot = [p for p in brute.toxic_marginals(model, t) if p > model.span_threshold]
        assert [s.p for s in got[i].spans] == pytest.approx(hot, abs=1e-6)


def test_op8_equals_brute_force(spark, sf, docs):
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    star = {r.doc_id: r.kept_doc_id for r in queries.op8_simhash_pairs(spark, sf).where("duplicate").collect()}
    assert star == brute.near_duplicates(rows) and star


def test_op8_has_a_row_for_each_document(spark, sf, docs):
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    got = queries.op8_simhash_pairs(spark, sf).collect()
    assert {r.doc_id: (r.class_id, r.links) for r in got} == brute.duplicate_classes(rows) and len(got) == len(rows)
    assert max(r.links for r in got) > 1


def test_duplicate_classes_of_many_versions(spark):
    """Rows follow the documents, however many pairs there are; copies, chains, odd rows and repeated ids."""
    rng = random.Random(8)
    words = ["".join(rng.choices("abcdefghilmnoprstu", k=7)) for _ in range(900)]
    rows = []
    for i in range(60):  # versions of one text
        text = words[:150]
        text[rng.randrange(150)] = words[300 + i]
        rows.append((i, " ".join(text)))
    rows += [(60 + i, rows[i][1]) for i in range(10)] + [(80, " ".join(words[400:550])), (81, None), (82, " ?! ")]
    want = brute.duplicate_classes(rows)
    docs = spark.createDataFrame([*rows, *rows[:3], (None, rows[0][1])], "doc_id long, text string")
    got = simhash.duplicate_classes(docs).collect()
    assert {r.doc_id: (r.class_id, r.links) for r in got} == want and len(got) == len(rows)
    assert sum(links for _, links in want.values()) > 10 * len(rows)
    assert {r.doc_id: r.kept_doc_id for r in got if r.duplicate} == brute.near_duplicates(rows)
    # a document with two texts joins their classes
    both = spark.createDataFrame([*rows, (80, rows[5][1])], "doc_id long, text string")
    assert {r.class_id for r in simhash.duplicate_classes(both).where("doc_id in (80, 5, 20)").collect()} == {0}
    assert simhash.duplicate_classes(docs.where("false")).count() == 0


def test_pipeline_equals_brute_force(spark, sf, docs, model):
    rows = {r.doc_id: r.asDict() for r in docs.select(*COLUMNS).collect()}
    rows = {i: r for i, r in rows.items() if brute.toxic_score(model, r["text"]) < model.threshold}
    gone = brute.near_duplicates([(i, r["text"]) for i, r in rows.items()])
    rows = {i: r for i, r in rows.items() if i not in gone}
    kept = spark.createDataFrame([tuple(r.values()) for r in rows.values()], docs.select(*COLUMNS).schema)
    pair = secrets.train(secrets.labelled_samples(kept, table(spark, sf, "labels"), table(spark, sf, "benchmark")))
    for r in rows.values():
        r["text"] = brute.redacted(pair, r["text"])
    clean = spark.createDataFrame([tuple(r.values()) for r in rows.values()], docs.select(*COLUMNS).schema).collect()
    want = Counter((i, t, rows[i]["lang"], rows[i]["source"], len(t), tuple(brute.tokens(t))) for i, t in brute.mixed_pieces(spark, clean))
    got = Counter((r.doc_id, r.text, r.lang, r.source, r.n_chars, tuple(r.token_ids)) for r in corpus_pipeline.run(spark, sf).collect())
    assert got == want and got


def test_pipeline_stages_on_odd_rows(spark, sf):
    """Nulls in any column, empty, blank and long texts, repeated rows, clashing columns, and no rows at all."""
    for name, stage in corpus_pipeline.STAGES:
        for rows in (odd_docs(spark), odd_docs(spark).where("false")):
            out = stage(spark, rows, sf)
            got = out.collect()
            assert out.columns == COLUMNS + (["token_ids"] if name == "bpe" else [])
            if not rows.take(1):
                assert not got
            elif name == "source_mixing":
                assert {r.doc_id for r in got} == {3, 4, 5, 6}
            elif name == "simhash_near_dedup":
                assert Counter(r.doc_id for r in got) == Counter([None, 1, 2, 3, 4, 5, 5, 6])
            else:
                assert len(got) == 8


def test_toxicity_on_documents_not_trained_on():
    import numpy as np
    import pyarrow as pa

    rows = toxic_corpus(1600, 1)
    model = toxicity.fit([r[1] for r in rows[:800]], [r[2] for r in rows[:800]])
    scores, spans = toxicity.score_texts(model, pa.array([r[1] for r in rows[800:]]))
    y = np.array([r[2] for r in rows[800:]], bool)
    assert ((scores >= model.threshold) == y).mean() > 0.99
    for (_, text, _), mine in zip(rows[800:], spans):
        assert {text[a:b] for a, b, _ in mine} <= {"grumble", "foulish", "nastoid"}
    # a long clean text is no worse than a short one
    long = " ".join(t for _, t, v in rows[800:] if not v)
    assert toxicity.score_texts(model, pa.array([long]))[0][0] < model.threshold


def test_toxicity_on_given_labels_held_out(spark):
    docs, labels = (table(spark, "/root/testdata/sf0.1", t) for t in ("documents", "labels"))
    h = F.pmod(F.xxhash64("doc_id"), F.lit(2))
    model = toxicity.train(docs, labels.where(h == 0))
    y = labels.where((h == 1) & F.col("toxic").isNotNull()).groupBy("doc_id").agg(F.max("toxic").alias("y"))
    got = toxicity.score_documents(docs, model).join(y, "doc_id").groupBy("y").agg(F.count("*").alias("n"), F.count_if("rejected").alias("hit"))
    got = {r.y: (r.hit, r.n) for r in got.collect()}
    print("held out: rejected of toxic", got[1], "of clean", got[0])
    assert got[1][0] >= 0.75 * got[1][1] and got[0][0] <= 0.02 * got[0][1]


def test_word_hash_reads_every_byte():
    import pyarrow as pa

    words = ["a", "ab", "é", "x" * 65_535, "x" * 65_536, "x" * 65_537, "x" * 70_000 + "y" + "x" * 70_000, "x" * 70_001 + "y" + "x" * 69_999]
    got = textops.word_hash(pa.array(words)).tolist()
    assert got == [brute.word_hash(w) for w in words] and len(set(got)) == len(words)


def test_unspaced_texts_that_differ_inside_are_no_copies(spark):
    rng = random.Random(3)
    ends = "".join(rng.choices("abcdefgh", k=20))
    rows = [(i, ends + "".join(rng.choices("abcdefgh", k=2960)) + ends) for i in range(6)]
    docs = spark.createDataFrame([*rows, (6, rows[0][1])], "doc_id long, text string")
    assert [(r.doc_id, r.kept_doc_id) for r in simhash.duplicate_edges(docs).collect()] == [(6, 0)]


def test_a_dropped_document_is_near_the_one_kept(spark):
    rng = random.Random(5)
    words = ["".join(rng.choices("abcdefghilmnoprstu", k=7)) for _ in range(4000)]
    text, rows = rng.choices(words, k=120), []
    for i in range(40):  # each version differs from the one before by four words
        rows.append((i, " ".join(text)))
        for _ in range(4):
            text[rng.randrange(120)] = rng.choice(words)
    edges = simhash.duplicate_edges(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    gone, kept = {r.doc_id for r in edges}, {r.kept_doc_id for r in edges}
    assert not gone & kept and len(set(range(40)) - gone) > 1
    assert all(r.distance <= simhash.GROUP_DISTANCE for r in edges)
    assert {r.doc_id: r.kept_doc_id for r in edges} == brute.near_duplicates(rows)


def test_long_conversation_ids_stay_apart(spark):
    rows = [(c, t, "user" if t % 2 == 0 else "assistant", f"{c} {t}") for c in (1234567890121, 1234567890122, 9223372036854775807) for t in range(5)]
    m = replies.messages_of_conversations(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))
    got = replies.format_trees(m, per_root=5).collect()
    assert len({r.root for r in got}) == 3 and len(got) == 6 and {r.branch_rank for r in got} == {1, 2}
    assert all(r.root.split(":")[0] in r.conversation for r in got)


def test_operators_run_from_another_folder(tmp_path):
    """Workers get the package from the operator itself, whatever table it is called on."""
    import subprocess

    code = """
import sys; sys.path.insert(0, sys.argv[1])
from pyspark.sql import SparkSession
from relvec.llm import simhash
s = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").getOrCreate()
print("rows", simhash.signature_table(s.createDataFrame([(1, "some words")], "doc_id long, text string")).count())
"""
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    done = subprocess.run([sys.executable, "-c", code, root], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=300)
    assert "rows 1" in done.stdout, done.stderr[-2000:]
