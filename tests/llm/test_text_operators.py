"""Toxicity, SimHash, secrets, mixing, BPE and binary ids against brute force, round trips and held-out accuracy."""

import itertools
import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from relvec.llm import bpe, components, mixing, queries, secrets, simhash, tokenbytes, toxicity
from relvec.session import table

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LABELS = "doc_id long, quality int, toxic int"


def odd_docs(spark):
    """Nulls in every column, empty, blank and long texts, repeats and clashing extra columns."""
    rows = [
        (1, None, None, None, None), (2, "", "en", "a", 0), (3, "  \n ", "en", "a", 4), (None, "plain words here and there", "en", None, 26),
        (4, "alpha beta gamma delta " * 4000, "en", "b", 92000), (5, "alpha beta", "en", "b", 10), (5, "alpha beta", "en", "b", 10), (6, "¡é ñ!", "es", "a", 5),
    ]
    df = spark.createDataFrame(rows, DOCS)
    for c in ("score", "rank", "token", "at", "k", "row", "ids", "prints", "whole", "rep", "block"):
        df = df.withColumn(c, F.lit(1))
    return df


def toxic_corpus(n, seed):
    rng = random.Random(seed)
    words = ["".join(rng.choices("aeioulmnrst", k=rng.randint(3, 7))) for _ in range(400)]
    bad = ["grumble", "foulish", "nastoid"]
    rows = []
    for i in range(n):
        w = rng.choices(words, k=rng.randint(20, 80))
        if toxic := i % 4 == 0:
            for _ in range(3):
                w.insert(rng.randrange(len(w)), rng.choice(bad) + rng.choice(["", ",", "."]))
        rows.append((i, " ".join(w), int(toxic)))
    return rows


# toxicity


def chain_brute(delta, start, trans):
    """Marginals by enumerating every tag sequence."""
    z, p = 0.0, np.zeros(len(delta))
    for tags in itertools.product((0, 1), repeat=len(delta)):
        s = start * tags[0] + sum(d * t for d, t in zip(delta, tags)) + sum(trans[a, b] for a, b in zip(tags, tags[1:]))
        z += np.exp(s)
        p += np.exp(s) * np.array(tags)
    return p / z


def test_crf_marginals_are_exact():
    rng = np.random.default_rng(3)
    for _ in range(20):
        lengths = rng.integers(0, 9, size=4)
        model = toxicity.CrfModel(start=float(rng.normal()), trans=rng.normal(size=(2, 2)) * 2)
        delta = rng.normal(size=lengths.sum()) * 2
        offsets = np.concatenate([[0], np.cumsum(lengths)])
        p, _, _ = toxicity.marginals(model, delta, offsets)
        for a, b in zip(offsets, offsets[1:]):
            if b > a:
                assert np.allclose(p[a:b], chain_brute(delta[a:b], model.start, model.trans), atol=1e-9)


def test_crf_blocks_agree_with_a_plain_loop():
    rng = np.random.default_rng(4)
    model = toxicity.CrfModel(start=0.3, trans=np.array([[1.0, -1.5], [-1.0, 2.0]]))
    delta = rng.normal(size=5000) * 3
    p, _, _ = toxicity.marginals(model, delta, np.array([0, 5000]))
    e = np.exp(model.trans)
    f, g = np.zeros((5000, 2)), np.ones((5000, 2))
    f[0] = [1, np.exp(0.3 + delta[0])]
    for i in range(1, 5000):
        f[i] = (f[i - 1] @ e) * [1, np.exp(delta[i])]
        f[i] /= f[i].sum()
    for i in range(4998, -1, -1):
        g[i] = e @ (g[i + 1] * [1, np.exp(delta[i + 1])])
        g[i] /= g[i].sum()
    q = f * g
    assert np.allclose(p, q[:, 1] / q.sum(1), atol=1e-9)


def test_op9_scores_every_document(spark, sf01):
    got = queries.op9_toxic_spans(spark, sf01).cache()
    docs = table(spark, sf01, "documents")
    assert sorted(r.doc_id for r in got.collect()) == sorted(r.doc_id for r in docs.collect())
    rejected = {r.doc_id for r in got.where("rejected").collect()}
    assert rejected == {r.doc_id for r in toxicity.toxic_documents(docs, table(spark, sf01, "labels")).collect()}
    assert got.where("not rejected").count() > 0 and got.where("score is null").count() == 0


def test_toxicity_odd_rows(spark):
    docs = odd_docs(spark)
    labels = spark.createDataFrame([(5, 1, 1), (2, None, None), (None, 1, 1), (4, 1, 0)], LABELS)
    scores = toxicity.score_documents(docs, toxicity.train(docs, labels)).collect()
    assert len(scores) == 8 and not any(r.rejected for r in scores)
    assert {r.score for r in scores if r.doc_id in (1, 2, 3)} == {0.0}
    kept = toxicity.drop_toxic(docs, labels)
    assert kept.count() == 8 and kept.columns == docs.columns
    empty = docs.where("false")
    assert toxicity.toxic_documents(empty, labels.where("false")).count() == 0


# SimHash


def near_copies(seed=2):
    rng = random.Random(seed)
    words = ["".join(rng.choices("abcdefghilmnoprstu", k=rng.randint(4, 8))) for _ in range(3000)]
    rows, groups = [], []
    for g in range(60):
        base = rng.choices(words, k=rng.randint(60, 300))
        mine = [len(rows)]
        rows.append((len(rows), " ".join(base)))
        for _ in range(g % 4):
            copy = list(base)
            for _ in range(max(1, int(len(base) * 0.04))):
                copy[rng.randrange(len(copy))] = rng.choice(words)
            mine.append(len(rows))
            rows.append((len(rows), " ".join(copy)))
        groups.append(mine)
    return rows, groups


def test_simhash_pairs_equal_brute_force(spark):
    rows, _ = near_copies()
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    sigs = simhash.signature_table(docs).withColumnRenamed("doc_id", "rep").select("rep", "prints")
    got = {(r.a, r.b): r.distance for r in simhash.verified_pairs(sigs).collect()}
    prints = {r.rep: np.array(r.prints, np.int32).view(np.uint32) for r in sigs.collect()}
    count = np.vectorize(lambda x: bin(int(x)).count("1"))
    want = {}
    for a, b in itertools.combinations(sorted(prints), 2):
        bits = count(prints[a] ^ prints[b])
        if bits.min() <= simhash.RADIUS and bits.sum() / 320 <= simhash.MAX_DISTANCE:
            want[a, b] = bits.sum() / 320
    assert got == pytest.approx(want)


def test_simhash_recall_on_planted_copies(spark):
    rows, groups = near_copies()
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    edges = {r.doc_id: r.kept_doc_id for r in simhash.duplicate_edges(docs).collect()}
    copies = [(c, g[0]) for g in groups for c in g[1:]]
    assert sum(edges.get(c) == k for c, k in copies) >= 0.9 * len(copies)
    assert not {g[0] for g in groups} & set(edges)
    left = {r.doc_id for r in simhash.drop_near_duplicates(docs).collect()}
    assert left == {i for i, _ in rows} - set(edges)


def test_simhash_reports_every_verified_pair(spark):
    rows, _ = near_copies()
    rows += [(len(rows), rows[0][1]), (len(rows) + 1, rows[1][1])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = simhash.duplicate_pairs(docs).collect()
    star = {(r.doc_id, r.kept_doc_id) for r in got if r.kind == "star"}
    assert star == {(r.doc_id, r.kept_doc_id) for r in simhash.duplicate_edges(docs).collect()}
    pairs = {(r.a, r.b) for r in got if r.kind == "pair"}
    assert all(r.distance <= simhash.MAX_DISTANCE for r in got if r.kind == "pair")
    kept = {k for _, k in star}
    assert any(a not in kept and b not in kept for a, b in pairs)
    assert [len(rows) - 2, len(rows) - 1] == sorted(m for r in got if r.kind == "members" for m in r.members if m != r.a)


def test_simhash_odd_rows(spark):
    docs = odd_docs(spark).unionByName(odd_docs(spark).where("doc_id = 4").withColumn("doc_id", F.lit(9).cast("long")))
    edges = [(r.doc_id, r.kept_doc_id) for r in simhash.duplicate_edges(docs).collect()]
    assert edges == [(9, 4)]
    kept = simhash.drop_near_duplicates(docs)
    assert kept.count() == 8 and kept.columns == docs.columns
    assert simhash.duplicate_edges(docs.where("false")).count() == 0


def test_simhash_thousands_of_copies_collapse(spark):
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.lit("one two three four five six seven eight nine ten eleven").alias("text"))
    edges = simhash.duplicate_edges(docs)
    assert edges.count() == 2999 and edges.select("kept_doc_id").distinct().collect()[0][0] == 0


def test_components_of_chains_and_stars(spark):
    pairs = [(i, i + 1) for i in range(40)] + [(100, i) for i in range(101, 120)] + [(7, 7), (200, 201), (200, 201)]
    got = {r.node: r.component for r in components.link_components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert {got[i] for i in range(41)} == {0} and {got[i] for i in range(100, 120)} == {100} and got[201] == 200
    assert components.link_components(spark.createDataFrame([], "a long, b long")).count() == 0


# secrets


def test_secret_models_held_out():
    rng = random.Random(6)
    parts = ["an", "er", "ing", "tion", "the", "ou", "re", "st", "en", "on", "al", "is", "com", "ve", "li"]
    words = ["".join(rng.choices(parts, k=rng.randint(1, 4))) for _ in range(2000)]
    pair = secrets.fit(secrets.random_strings(3000, 1), secrets.ordinary_strings([" ".join(words[:1000])], 6000, 2))
    good = secrets.score(pair, secrets.random_strings(1000, 91))
    bad = secrets.score(pair, secrets.ordinary_strings([" ".join(words[1000:])], 1000, 92))
    assert (good > pair.threshold).mean() > 0.97 and (bad <= pair.threshold).mean() > 0.98


def test_secret_score_is_the_plain_sum():
    pair = secrets.fit(["a1B2c3D4" * 4] * 10, ["ordinary_identifier_name"] * 10)
    for s in ("abcDEF123_-+/=", "x", "é~abc"):
        c = [secrets._CODE[b] for b in s.encode("latin-1", "replace")]
        assert secrets.score(pair, [s, s])[1] == pytest.approx(pair.first[c[0]] + sum(pair.step[a, b] for a, b in zip(c, c[1:])))


def test_secret_scan_finds_tokens(spark, sf01):
    docs = table(spark, sf01, "documents")
    pair = secrets.train(secrets.labelled_samples(docs, table(spark, sf01, "labels"), table(spark, sf01, "benchmark")))
    got = secrets.scan(docs, pair).collect()
    text = {r.doc_id: r.text for r in docs.collect()}
    assert all(text[r.doc_id][r.start : r.end] == r.secret for r in got)
    import re

    planted = {(i, m.group(1)) for i, t in text.items() for m in re.finditer(r'(?i)token = "([0-9a-f]{40})"', t)}
    found = {(r.doc_id, r.secret) for r in got}
    assert planted <= found and len(found - planted) <= 0.05 * len(planted) + 1
    clean = secrets.redact(docs, pair)
    assert clean.count() == docs.count() and secrets.scan(clean, pair).count() == 0
    assert clean.where(F.length("text") != F.col("n_chars")).count() == docs.where(F.length("text") != F.col("n_chars")).count()


def test_secrets_joined_to_paths_are_found(spark, sf01):
    docs = table(spark, sf01, "documents")
    pair = secrets.train(secrets.labelled_samples(docs, table(spark, sf01, "labels"), table(spark, sf01, "benchmark")))
    rng = random.Random(8)
    b62, hexa = secrets._CLASSES[:62], "0123456789abcdef"
    for prefix in ("static/documents/archive/reports/quarterly/", "static/documents/archive/reports/quarterly/with/some/more/folders/below/", "customer_access_token_value="):
        for chars, n in ((b62, 20), (hexa, 32), (hexa, 40), (b62, 40)):
            keys = ["".join(rng.choices(chars, k=n)) for _ in range(300)]
            got = secrets.find(pair, [f"see {prefix}{k} now" for k in keys])
            start = 4 + len(prefix)
            assert np.mean([any(a <= start and z >= start + n for a, z, _ in spans) for spans in got]) >= 0.9, (prefix, n)
            assert not any(secrets.find(pair, [f"see {prefix}[SECRET] now"]))
    assert pair.least < 20
    short = secrets.find(pair, ["".join(rng.choices(b62, k=pair.least + 1)) for _ in range(300)])
    assert np.mean([bool(x) for x in short]) >= 0.8
    two = "a" + "".join(rng.choices(b62, k=32)) + "/documents/archive/reports/" + "".join(rng.choices(b62, k=32))
    # a short stretch between two keys may go with them; neither key stays
    inside = {i for a, z, _ in secrets.find(pair, [two])[0] for i in range(a, z)}
    assert set(range(1, 33)) | set(range(len(two) - 32, len(two))) <= inside


def test_secret_odd_rows(spark):
    docs = odd_docs(spark)
    pair = secrets.fit(secrets.random_strings(500), secrets.ordinary_strings(["word"], 500))
    assert secrets.scan(docs, pair).count() == 0
    assert sorted(map(str, secrets.redact(docs, pair).collect())) == sorted(map(str, docs.collect()))
    assert secrets.scan(docs.where("false"), pair).count() == 0
    nothing = secrets.labelled_samples(docs.where("false"), spark.createDataFrame([], LABELS), spark.createDataFrame([], "item_id long, text string"))
    assert secrets.train(nothing).threshold >= 0


# mixing


def test_tokens_put_together_are_the_text():
    texts = ["  lead and trail  ", "one", "", "a\n\nb\tc ", "é è x y"]
    body, rel, starts, per = mixing.token_starts(pa.array(texts))
    for i, t in enumerate(texts):
        edges = [*starts[per[i] : per[i + 1]], rel[i + 1]]
        parts = [body[a:b].tobytes().decode() for a, b in zip(edges, edges[1:])]
        assert "".join(parts) == t and len(parts) == (len(t.replace(" ", "_").split()) if t.strip() else 0)


def test_permutation_is_one():
    for n in (1, 2, 3, 7, 64, 1000):
        for key in (0, 5):
            assert sorted(mixing.permute(np.arange(n), np.full(n, n), np.full(n, key))) == list(range(n))


def test_mix_equals_brute_force(spark, sf01):
    docs = table(spark, sf01, "documents")
    weights = {f"src{i}": float(i + 1) for i in range(20)} | {None: 1.0, "absent": 3.0}
    docs = docs.withColumn("source", F.when(F.col("doc_id") % 17 != 0, F.col("source")))
    size, per_shard, shards = 128, 64, 9
    got = mixing.mix(docs, weights, size, per_shard, shards).collect()
    assert {(r.shard, r.slot) for r in got} == set(itertools.product(range(shards), range(per_shard)))
    # streams rebuilt one document after the other
    order = {r.doc_id: r.h for r in docs.select("doc_id", F.xxhash64(F.lit(mixing.SEED), "doc_id").alias("h")).collect()}
    buckets = {i: (h >> 17) % max(1, -(-docs.count() // mixing.BUCKET_DOCS)) for i, h in order.items()}
    streams, owners = {}, {}

    def joined(s, a, z):
        """Tokens a..z of a source, a separator where the document changes."""
        out, last = "", None
        for token, owner in zip(streams[s][a:z], owners[s][a:z]):
            out += (mixing.SEPARATOR if last is not None and owner != last else "") + token
            last = owner
        return out

    for r in sorted(docs.collect(), key=lambda r: (buckets[r.doc_id], order[r.doc_id], r.doc_id)):
        body, rel, starts, per = mixing.token_starts(pa.array([r.text]))
        edges = [*starts, rel[1]]
        toks = [body[a:b].tobytes().decode() for a, b in zip(edges, edges[1:])]
        streams.setdefault(r.source, []).extend(toks)
        owners.setdefault(r.source, []).extend([r.doc_id] * len(toks))
    live = sorted((s for s in streams if weights.get(s)), key=lambda s: (s is None, s or ""))
    p = np.array([weights[s] for s in live])
    p /= p.sum()
    begun = dict.fromkeys(live, 0)
    for shard in range(shards):
        counts = np.random.default_rng([mixing.SEED, shard]).multinomial(per_shard, p)
        for s, c in zip(live, counts):
            n = -(-len(streams[s]) // size)
            want = []
            for i in range(begun[s], begun[s] + c):
                epoch, place = divmod(i, n)
                b = int(mixing.permute(np.array([place]), np.array([n]), np.array([mixing.source_key(s, epoch, mixing.SEED)]))[0])
                ids = list(dict.fromkeys(owners[s][b * size : (b + 1) * size]))
                want.append((epoch, b, joined(s, b * size, (b + 1) * size), ids))
            begun[s] += c
            mine = [(r.epoch, r.block, r.text, r.doc_ids) for r in got if r.shard == shard and r.source == s]
            assert sorted(mine) == sorted(want)


def test_mix_odd_rows(spark):
    got = mixing.mix(odd_docs(spark), block_tokens=1000, per_shard=8, weights={"a": 1.0, "b": 1.0, None: 1.0}, shards=4).collect()
    assert len(got) == 32 and {r.source for r in got} <= {"a", "b"}
    assert mixing.mix(odd_docs(spark).where("false")).count() == 0
    one = mixing.mix(odd_docs(spark), block_tokens=1000, per_shard=32, weights={"b": 1.0}, shards=1).collect()
    # b: 16,000 words of document 4 and twice the two words of document 5
    assert {r.block for r in one} == set(range(17)) and sum(len(r.text.split()) for r in one if r.epoch == 0) == 16004


def test_pieces_keep_every_document(spark, sf01):
    docs = table(spark, sf01, "documents").where("doc_id < 300 and length(text) > 0")
    kw = {"block_tokens": 128, "per_shard": 64, "shards": 40, "carry": ("lang",)}
    rows = mixing.mix_pieces(docs, **kw).collect()
    whole = {r.doc_id: r for r in docs.collect()}
    assert {r.doc_id for r in rows} == set(whole)
    assert all(r.lang == whole[r.doc_id].lang and r.source == whole[r.doc_id].source for r in rows)
    blocks, texts = {}, {}
    for r in sorted(rows, key=lambda r: (r.shard, r.slot, r.at)):
        blocks.setdefault((r.shard, r.slot), []).append(r.text)
        texts.setdefault(r.doc_id, {})[r.at] = r.text
    assert all("".join(t for _, t in sorted(texts[i].items())) == whole[i].text for i in whole)
    assert {k: mixing.SEPARATOR.join(v) for k, v in blocks.items()} == {(r.shard, r.slot): r.text for r in mixing.mix(docs, **kw).collect()}


def test_pipeline_mixing_keeps_every_document(spark, sf01):
    docs = table(spark, sf01, "documents").where("doc_id < 300 and length(text) > 0")
    got = corpus_pipeline._mixing(spark, docs, sf01)
    blocks = mixing.mix(docs).select(F.explode("doc_ids").alias("doc_id")).distinct()
    assert {r.doc_id for r in got.select("doc_id").distinct().collect()} == {r.doc_id for r in blocks.collect()}
    assert got.join(docs.select("doc_id", F.col("lang").alias("own")), "doc_id").where("not lang <=> own").count() == 0


def test_default_shards_draw_every_block(spark):
    rows = [(f"s{i}", 5000 if i == 0 else 600) for i in range(20)]
    sizes = spark.createDataFrame([(s, n * 512, n) for s, n in rows], "source string, tokens long, blocks long")
    weights = mixing.tempered(sizes)
    shards = mixing.epoch_shards(sizes, weights, 64)
    drawn = mixing.draw_slots(sizes, weights, shards, 64).groupBy("source").agg(F.count_distinct("block").alias("n"))
    assert {r.source: r.n for r in drawn.collect()} == dict(rows)
    assert mixing.epoch_shards(sizes.where("false"), {}, 64) == 0
    assert mixing.draw_slots(sizes.where("false"), {}, 4, 64).count() == 0


def test_mix_leaves_no_document_of_a_hot_source(spark):
    docs = spark.range(400).select(F.col("id").alias("doc_id"), F.repeat(F.lit("word "), 40).alias("text"), F.when(F.col("id") < 200, "hot").otherwise(F.concat(F.lit("s"), F.col("id") % 19)).alias("source"))
    got = mixing.mix(docs, block_tokens=16, per_shard=16)
    assert got.select(F.explode("doc_ids")).distinct().count() == 400


# BPE


@pytest.mark.parametrize("window", [1, 2, 8])
def test_tree_concatenation_equals_whole(window):
    rng = random.Random(5)
    path = bpe.VOCABULARY
    samples = ["The quick brown fox " * 30, "aaaaaaaaaaaaaaaaaaaaaaaaaaaaaaaa" * 9, "    \n\n\n\n      x" * 40, "Größe naïve 漢字 🙂🙂🙂" * 20, "abababababc" * 50, "=-=-=-=-" * 60]
    samples += ["".join(rng.choices("etaoin shrdlu\n", k=500)) for _ in range(20)]
    for t in samples:
        raw = t.encode()
        for size in (7, 33, 200):
            parts = [bpe.encode_piece(path, p) for p in bpe.cut(raw, size)]
            assert bpe.join_all(path, parts, window) == bpe.encode_piece(path, raw)


def test_bpe_table_round_trip(spark, sf01):
    docs = table(spark, sf01, "documents")
    out = bpe.encode(docs, segment_bytes=1500).cache()
    assert out.count() == docs.count() and out.columns == [*docs.columns, "token_ids"]
    assert bpe.decode(out).where("decoded <> text").count() == 0
    for r in out.collect():
        assert r.token_ids == bpe.encode_piece(bpe.VOCABULARY, r.text.encode())


def test_bpe_odd_rows(spark):
    docs = odd_docs(spark)
    out = bpe.encode(docs, segment_bytes=1000)
    rows = {r.doc_id: r for r in out.collect()}
    assert out.count() == 8 and rows[1].token_ids is None and rows[2].token_ids == [] and rows[4].n_chars == 92000
    back = bpe.decode(out).collect()
    assert all(r.decoded == r.text for r in back)
    assert bpe.encode(docs.where("false")).count() == 0
    with pytest.raises(ValueError):
        bpe.encode(docs.withColumn("token_ids", F.lit(1)))


# binary ids


def test_pack_round_trip_with_long_values():
    rng = np.random.default_rng(1)
    for n in (0, 1, 2, 3, 4, 5, 1001):
        v = rng.integers(0, 2 ** rng.integers(1, 33, size=n), dtype=np.uint64).astype(np.uint32) if n else np.zeros(0, np.uint32)
        c, d = tokenbytes.pack(v)
        assert len(c) == -(-n // 4) and np.array_equal(tokenbytes.unpack(c, d, n), v)


def test_ids_are_those_of_the_whole_text(spark, sf01):
    enc = tokenbytes.tokenizer(tokenbytes.VOCABULARY)[0]
    texts = [r.text for r in table(spark, sf01, "documents").collect()]
    texts += ["", "  two  spaces ", "tab\tend\n\n x", "it's we'll 12 345", "a\x1cb \x1d c", " nbsp  em", "trail \n", "漢字 kana 🙂 !?"]
    for t in texts:
        assert np.frombuffer(tokenbytes.text_ids(tokenbytes.VOCABULARY, t), "<u2").tolist() == enc.encode_ordinary(t)


def test_binary_ids_round_trip_and_ranks(spark, sf):
    docs = table(spark, sf, "documents")
    encoded, ranks = tokenbytes.encode_binary(docs)
    enc = tokenbytes.tokenizer(tokenbytes.VOCABULARY)[0]
    want = {r.doc_id: enc.encode_ordinary(r.text) for r in docs.collect()}
    got = {r.doc_id: r.token_ids for r in tokenbytes.decode_binary(encoded, ranks).collect()}
    assert got == want
    n = np.bincount([t for x in want.values() for t in x], minlength=50256)
    order = sorted(range(50256), key=lambda t: (-n[t], t))
    assert [r.token for r in ranks.orderBy("rank").collect()] == order


def test_op5_and_op6_decode_what_they_encode(spark, sf):
    docs = table(spark, sf, "documents")
    five = queries.op5_bpe_tree(spark, sf).collect()
    assert len(five) == docs.count() and all(r.same for r in five)
    rows = queries.op6_token_bytes(spark, sf).collect()
    (back,) = [np.array(r.ranks) for r in rows if r.ranks is not None]
    coded = [r for r in rows if r.ranks is None]
    assert len(coded) == docs.count() and all(r.same for r in coded)
    enc = tokenbytes.tokenizer(tokenbytes.VOCABULARY)[0]
    want = {r.doc_id: enc.encode_ordinary(r.text) for r in docs.collect()}
    assert {r.doc_id: back[tokenbytes.unpack(r.control, r.data, r.n_tokens)].tolist() for r in coded} == want


def test_op6_odd_rows(spark):
    rows = tokenbytes.encode_checked(odd_docs(spark)).where("ranks is null").collect()
    assert len(rows) == 8 and sum(r.same is None for r in rows) == 1 and all(r.same for r in rows if r.control is not None)


def test_binary_ids_odd_rows(spark):
    docs = odd_docs(spark)
    encoded, ranks = tokenbytes.encode_binary(docs)
    rows = {r.doc_id: r for r in encoded.collect()}
    assert encoded.count() == 8 and rows[1].control is None and rows[2].n_tokens == 0 and rows[2].data == b""
    assert tokenbytes.decode_binary(encoded, ranks).where("token_ids is null").count() == 1
    empty, _ = tokenbytes.encode_binary(docs.where("false"))
    assert empty.count() == 0


def test_bpe_decodes_lists_without_a_scalar_for_each_token():
    path = bpe.VOCABULARY
    texts = ["", "plain words", "grüße 漢字", "x" * 5000, "\n\n tail "]
    ids = [bpe.encode_piece(path, t.encode()) for t in texts]
    cut = bpe.encode_piece(path, "漢".encode())[:1]  # may end inside a character
    col = pa.array([[7], None, *ids, cut, None], pa.list_(pa.int32())).slice(1)
    want = [None, *texts, bpe.decode_ids(path, cut).decode("utf-8", "replace"), None]
    assert bpe.decode_lists(path, col).to_pylist() == want
    assert bpe.decode_lists(path, col.slice(0, 0)).to_pylist() == []
    broken = pa.array([bpe.encode_piece(path, b"a\xffb"), ids[1]], pa.list_(pa.int32()))
    assert bpe.decode_lists(path, broken).to_pylist() == ["a�b", texts[1]]
    parts = pa.array([[9], *ids], pa.list_(pa.int32())).slice(1)
    assert bpe.lists(parts) == ids
