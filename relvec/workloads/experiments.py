"""Parameter sweeps as long tables (config, metric, value): how each measure moves with each parameter.

Sizes follow the given tables; times are of this machine and serve for ratios only.
"""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from relvec.functions import arrays
from relvec.operators import baselines, build, codebook, filterorder, localindex, measure, route, search
from relvec.operators.codebook import Codebook
from relvec.plans import cost, planner
from relvec.session import map_arrow, stored
from relvec.sources import vectors
from relvec.workloads import retrieval

K = 10
SCHEMA = "config string, metric string, value double"


#: Most bytes of an Arrow batch: a row of packed queries and payloads holds megabytes, and 64 MB of them for each task fill an executor.
BATCH_BYTES = 8 << 20


def _small_batches(spark: SparkSession) -> None:
    """For the session, where its own limit is not lower; rows and results stay as they are."""
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark.sparkContext._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get(name)) > BATCH_BYTES:
        spark.conf.set(name, str(BATCH_BYTES))


class Table:
    """Collects rows of one experiment."""

    def __init__(self, spark: SparkSession):
        self.spark, self.rows = spark, []

    def add(self, config: str, **values) -> None:
        self.rows += [(config, m, float(v)) for m, v in values.items() if v is not None]

    def df(self) -> DataFrame:
        return self.spark.createDataFrame(self.rows, SCHEMA)


class Bench:
    """A corpus with trained codebook, queries, exact truth and routed documents, each made once."""

    def __init__(self, spark: SparkSession, docs: DataFrame, queries: DataFrame, cells: int, metric: str = "l2", k: int = 100, iters: int = 5):
        self.spark = spark
        _small_batches(spark)
        self.docs, self.queries = stored(docs.select("id", "vec"), "xp-docs"), stored(queries.select("qid", "qvec"), "xp-queries")
        self.dim = len(self.docs.first().vec)
        self.n, self.m, self.k = self.docs.count(), self.queries.count(), k
        self.book = codebook.train(self.docs, cells, metric, iters=iters)
        self.assigned = stored(route.assign(self.docs, self.book, with_dist=True), "xp-routed")
        self.truth = stored(baselines.brute_force(self.queries, self.docs, k, metric), "xp-truth")

    def index(self, kind: str, cap: int | None = build.CAP, **params) -> tuple[DataFrame, float]:
        t = time.perf_counter()
        made = stored(build.cells(self.assigned, kind, self.book.metric, cap, params, version=self.book.version), "xp-index")
        return made, time.perf_counter() - t

    def search(self, index: DataFrame, k: int, p: int, **params) -> tuple[DataFrame, float]:
        t = time.perf_counter()
        out = stored(search.run(self.queries, index, self.book, k, p, params=params), "xp-result")
        return out, time.perf_counter() - t

    def recall(self, result: DataFrame, truth: DataFrame, *ks: int) -> dict[str, float]:
        return {f"recall_at_{k}": measure.recall_value(result, truth, k) for k in ks}


def _emb(spark: SparkSession, sf: str, cells: int = 20) -> Bench:
    return Bench(spark, vectors.emb(spark, sf), vectors.emb_queries(spark, sf), cells)


def _expanded(spark: SparkSession, sf: str, copies: int = 10, cells: int = 32, k: int = 100) -> Bench:
    d = vectors.expanded(spark, sf, copies)
    return Bench(spark, d, vectors.emb_queries(spark, sf), cells, k=k)


def e2_bitwidth(spark: SparkSession, sf: str) -> DataFrame:
    """Bits per dimension against raw vectors under one codebook, all cells probed."""
    b, t = _emb(spark, sf), Table(spark)
    flat, _ = b.index("FLAT")
    ref, _ = b.search(flat, b.k, b.book.k)
    for kind in ("RBQ1", "RBQ4", "RBQ8", "FLAT"):
        index, _ = b.index(kind)
        got, _ = b.search(index, b.k, b.book.k)
        c = measure.compression(index, b.dim).first()
        t.add(kind, **b.recall(got, ref, 1, 10, 100), bytes_per_vector=c.bytes_per_vector, ratio=c.ratio, closed_form_bytes=localindex.factor_bytes(kind, b.dim))
    return t.df()


def e3_segment_size(spark: SparkSession, sf: str) -> DataFrame:
    """Segment cap: recall of raw vectors stays, quantised recall rises slightly, build time falls with larger segments."""
    b, t = _emb(spark, sf), Table(spark)
    flat, _ = b.index("FLAT", None)
    ref, _ = b.search(flat, b.k, 8)
    for kind in ("FLAT", "RBQ4", "RBQ8"):
        for cap in (8, 32, None):
            index, built = b.index(kind, cap)
            got, took = b.search(index, b.k, 8)
            m = measure.memory(index).first()
            t.add(f"{kind} cap={cap}", **b.recall(got, ref, 1, 10, 100), build_s=built, search_s=took, segments=m.segments, peak_segment_bytes=m.peak_segment_bytes)
    return t.df()


def e4_dist_vs_mono(spark: SparkSession, sf: str) -> DataFrame:
    """The relational path against one process on the same centroids: equal for raw vectors, close for codes."""
    b, t = _emb(spark, sf), Table(spark)
    kinds = ("FLAT", "RBQ4", "RBQ8")
    ones = stored(baselines.one_process(b.queries, b.docs, b.book, kinds, b.k, 8), "e4-one")
    for kind in kinds:
        one = ones.where(F.col("kind") == kind)
        index, _ = b.index(kind, 16)
        many, _ = b.search(index, b.k, 8)
        for label, r in (("monolith", one), ("distributed", many)):
            t.add(f"{kind} {label}", **b.recall(r, b.truth, 1, 10, 100))
    return t.df()


def e5_skew(spark: SparkSession, sf: str) -> DataFrame:
    """Cell sizes before and after segmentation, on a skewed and a mild corpus, and on one with a giant cell."""
    t = Table(spark)
    sources = {"documents": (vectors.docs(spark, sf, 256), 32, 16), "lines": (vectors.line(spark, sf), 128, 64), "skewed lines": (vectors.skewed(spark, sf), 128, 64)}
    for name, (docs, cells, cap) in sources.items():
        docs = stored(docs.select("id", "vec"), "e5")
        # the giant cell comes from data that the codebook was not trained on, as a later snapshot would bring it
        book = codebook.train(vectors.line(spark, sf) if name == "skewed lines" else docs, cells, iters=3)
        a = stored(route.assign(docs, book), "e5-routed")
        before = measure.skew(a.groupBy("cell_id").agg(F.count("*").alias("n"))).first()
        segs = build.hashed_segments(a, cap).groupBy("cell_id", "seg_id").agg(F.count("*").alias("n"))
        after = measure.skew(segs).first()
        for label, r in (("cells", before), (f"segments of {cap}", after)):
            t.add(f"{name}: {label}", count=r.cells, median=r["median"], p95=r.p95, largest=r.largest, max_over_median=r.max_over_median, max_over_mean=r.max_over_mean)
    return t.df()


def e6_yield(spark: SparkSession, sf: str) -> DataFrame:
    """Rows returned of ten: filter first, filter after, fetch more, filtered scan."""
    b, t = _emb(spark, sf), Table(spark)
    docs = stored(vectors.emb(spark, sf), "e6")
    index, _ = b.index("FLAT")
    for p in ("label = 3", "label < 5", "id % 100 = 7"):
        n = docs.where(p).count()
        ways = {
            "pre-filter": filterorder.pre(b.queries, docs, p, b.book, K, b.book.k), "post-filter": filterorder.post(b.queries, index, docs, p, b.book, K, b.book.k),
            "over-retrieval": filterorder.over_retrieve(b.queries, index, docs, p, b.book, K, b.book.k), "filtered scan": baselines.brute_force(b.queries, docs.where(p), K),
        }
        for label, r in ways.items():
            y = measure.yields(r, b.queries, K, n).first()
            t.add(f"{p}: {label}", mean_yield=y.mean_yield, min_yield=y.min_yield, short_queries=y.short, available=n)
    return t.df()


def _lines(spark: SparkSession, sf: str, cells: int = 128, k: int = K) -> Bench:
    """Line items, and every one whose id is divisible by 50 as a query, moved a little, in the same eight numbers."""
    d = stored(vectors.line(spark, sf).select("id", "vec"), "xp-lines")
    q = d.where("id % 50 = 0")
    return Bench(spark, d, q.select(F.col("id").alias("qid"), F.transform("vec", lambda x: (x + 0.01).cast("float")).alias("qvec")), cells, k=k, iters=3)


def e7_selectivity(spark: SparkSession, sf: str) -> DataFrame:
    """Recall of filtering before and after the search, over selectivities, raw and eight bits. Rows keep their cells whatever the
    filter, so both sides are routed once; exact answers serve both kinds."""
    b, t = _lines(spark, sf), Table(spark)
    expanded = stored(route.expand(b.queries, b.book, 8), "e7-probes")
    passing = {x: F.pmod(F.xxhash64("id"), F.lit(100)) < x for x in retrieval.SIGMAS}
    truth = {x: b.truth if x >= 100 else stored(baselines.brute_force(b.queries, b.docs.where(p), K), "e7-truth") for x, p in passing.items()}
    for kind in ("FLAT", "RBQ8"):
        index, _ = b.index(kind)
        post_all = stored(search.merge_topk(search.probe(expanded, index, K), K), "e7-post")
        for x, p in passing.items():
            kept = build.cells(b.assigned.where(p), kind, b.book.metric, version=b.book.version)
            pre = search.merge_topk(search.probe(expanded, kept, K), K) if x < 100 else post_all
            post = search.merge_topk(post_all.where(p), K)
            a, z = measure.recall_value(pre, truth[x], K), measure.recall_value(post, truth[x], K)
            t.add(f"{kind} sigma={x}%", pre_recall=a, post_recall=z, ratio=a / z if z else None)
    return t.df()


def e7b_correlated(spark: SparkSession, sf: str) -> DataFrame:
    """A predicate that goes with the cells: one language of hashed documents, queries from all."""
    t = Table(spark)
    d = stored(vectors.docs(spark, sf, 256), "e7b")
    q = d.select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    b = Bench(spark, d, q, 32, k=K, iters=3)
    for label, p in (("lang = 'de'", F.col("lang") == "de"), ("uniform", F.col("id") % 100 < 15)):
        kept = stored(d.where(p).select("id", "vec"), "e7b-kept")
        truth = baselines.brute_force(b.queries, kept, K)
        for probes in (2, 8, 32):
            r = planner.similarity_topk(kept, b.queries, K, codebook=b.book, nprobe=probes)
            y = measure.yields(r, b.queries, K).first()
            t.add(f"{label} nprobe={probes}", recall=measure.recall_value(r, truth, K), mean_yield=y.mean_yield)
    return t.df()


def _against_exact(docs: DataFrame, q: DataFrame, metric: str, p: int) -> dict[str, float]:
    """Search in p of 32 cells against exact search. Neither probes nor hits are stored: a probe repeats its query's vector."""
    docs = stored(docs.select("id", "vec"), "e8")
    q = docs.select(F.col("id").alias("qid"), F.col("vec").alias("qvec")) if q is None else stored(q, "e8-queries")
    t0 = time.perf_counter()
    truth = stored(baselines.brute_force(q, docs, K, metric, keep_blocks=True), "e8-truth")
    brute = time.perf_counter() - t0
    b = codebook.train(docs, 32, metric, iters=4)
    index = stored(build.cells(route.assign(docs, b), "FLAT", metric, build.max_cap(b.dim)), "e8-index")
    t0 = time.perf_counter()
    blocks = search.routed_blocks(q, b, p)
    r = stored(search.merge_topk(search.probe_blocks(blocks, index, K), K), "e8-result")
    took = time.perf_counter() - t0
    probes = blocks.groupBy("cell_id").agg(F.sum("m").alias("m"))
    return _compared(r, truth, measure.work_of_cells(probes, index, q).first()[0], docs.count(), brute, took)


def _sparse_against_exact(docs: DataFrame, q: DataFrame, dim: int, p: int) -> dict[str, float]:
    """The same by cosine of sparse rows (id, pos, val): no row leaves a worker laid out in full."""
    docs, q = stored(docs, "e8"), stored(q, "e8-queries")
    t0 = time.perf_counter()
    truth = stored(baselines.sparse_cosine(q, docs, K, dim, keep_blocks=True), "e8-truth")
    brute = time.perf_counter() - t0
    b = codebook.train(docs, 32, "cosine", iters=4, dim=dim)
    index = stored(baselines.sparse_cells(docs, b, dim), "e8-index")
    t0 = time.perf_counter()
    r = stored(search.merge_topk(baselines.sparse_probe(q, index, b, K, dim, p), K), "e8-result")
    took = time.perf_counter() - t0
    return _compared(r, truth, baselines.sparse_work(q, index, b, dim, p).first()[0], docs.count(), brute, took)


def _compared(r: DataFrame, truth: DataFrame, scanned: float, n: int, brute: float, took: float) -> dict[str, float]:
    return {"recall": measure.recall_value(r, truth, K), "scanned_per_query": scanned, "work_saved": 1 - scanned / n, "brute_s": brute, "search_s": took}


def e8_workloads(spark: SparkSession, sf: str) -> DataFrame:
    """The applied workloads against exact search: recall, distances saved, time."""
    t = Table(spark)
    _small_batches(spark)
    t.add("candidates", **_against_exact(vectors.expanded(spark, sf, 10), vectors.emb_queries(spark, sf), "l2", 8))
    t.add("near-duplicates", **_against_exact(vectors.docs(spark, sf, 512), None, "cosine", 8))
    t.add("content", **_sparse_against_exact(vectors.pages(spark, sf, 5120, sparse=True), vectors.conv(spark, sf, 5120, sparse=True).where("role = 'user'").drop("role"), 5120, 8))
    t.add("entities", **_against_exact(vectors.docs(spark, sf, 256), vectors.bench_queries(spark, sf, 256), "cosine", 12))
    ci = measure.binomial_ci(0.983, 2931)
    t.add("published sample", low=ci[0], high=ci[1])
    return t.df()


def e9_scaling(spark: SparkSession, sf: str) -> DataFrame:
    """Growing corpora, raw and four bits, stored index and on the fly; the slope of log time on log size. Eight cells and all of
    them are probed, and the recall of each search is measured against exact answers."""
    t = Table(spark)
    kinds, modes = ("FLAT", "RBQ4"), ("stored", "on the fly", "all cells")
    runs: dict[tuple[str, str], list[tuple[float, float]]] = {(kind, mode): [] for kind in kinds for mode in modes}
    builds: dict[str, float] = {}
    for copies in (1, 4, 16):
        b = Bench(spark, vectors.expanded(spark, sf, copies), vectors.emb_queries(spark, sf), 32, k=K, iters=2)
        for kind in kinds:
            index, builds[kind] = b.index(kind, 1000)
            got, took = b.search(index, K, 8)
            whole, all_took = b.search(index, K, b.book.k)
            with measure.observe(spark) as run:
                t0 = time.perf_counter()
                flown = stored(planner.similarity_topk(b.docs, b.queries, K, codebook=b.book, nprobe=8, index_type=kind, segment_cap=1000), "e9")
                fly = time.perf_counter() - t0
            m = measure.memory(index).first()
            t.add(f"{kind} n={b.n}", build_s=builds[kind], stored_search_s=took, on_the_fly_s=fly, all_cells_s=all_took, index_bytes=m.total_bytes, peak_segment_bytes=m.peak_segment_bytes, spill_bytes=run.total("disk_spill"), shuffle_bytes=run.total("shuffle_write"),
                  stored_recall=measure.recall_value(got, b.truth, K), on_the_fly_recall=measure.recall_value(flown, b.truth, K), all_cells_recall=measure.recall_value(whole, b.truth, K))
            for mode, s in zip(modes, (took, fly, all_took), strict=True):
                runs[kind, mode].append((b.n, s))
    for kind in kinds:
        for mode in modes:
            t.add(f"{kind} {mode}", exponent=measure.scaling(spark, [(float(n), s) for n, s in runs[kind, mode]]).first()[0])
        gain = runs[kind, "on the fly"][-1][1] - runs[kind, "stored"][-1][1]
        t.add(f"{kind} break-even", searches=cost.advise(2, gain + 1e-9, builds[kind], 0)["break_even"] if gain > 0 else None)
    return t.df()


def e9_network(spark: SparkSession, sf: str) -> DataFrame:
    """Bytes exchanged by the engine, by a full shuffle and by visiting all shards; the closed forms at published scale."""
    b, t = _expanded(spark, sf), Table(spark)
    index, _ = b.index("FLAT", 1000)
    ways = {
        "probe a stored index": lambda: search.run(b.queries, index, b.book, K, 4), "build and probe": lambda: planner.similarity_topk(b.docs, b.queries, K, codebook=b.book, nprobe=4),
        "shuffle the corpus": lambda: baselines.shuffle_scan(b.queries, b.docs, K), "visit all shards": lambda: baselines.broadcast_scan(b.queries, b.docs, K),
    }
    for label, f in ways.items():
        with measure.observe(spark, label) as run:
            stored(f(), "e9n")
        t.add(label, shuffle_bytes=run.total("shuffle_write"), spill_bytes=run.total("disk_spill"))
    t.add("measured codebook", bytes=b.book.nbytes())
    t.add("published scale", **{k: v for k, v in cost.network(100, 100_000, 512, 700_000, 50, n=700_000_000).items()})
    f = measure.fanout(route.expand(b.queries, b.book, 4), 16).first()
    t.add("fan-out of 16 shards", mean_shards=f.mean_shards, naive=f.naive)
    return t.df()


LOCAL = (("FLAT", {}), ("IVF_FLAT", {"probes": 1}), ("IVF_FLAT", {"probes": 4}), ("SQ8", {}), ("RBQ1", {}), ("RBQ4", {}), ("RBQ8", {}), ("HNSW", {"ef": 32}), ("HNSW_SQ", {"ef": 32}))


def e10_local_recall(spark: SparkSession, sf: str) -> DataFrame:
    """Local recall of each index type at one global probe count, and the product rule."""
    b, t = _emb(spark, sf, 8), Table(spark)
    p = 4
    expanded = stored(route.expand(b.queries, b.book, p), "e10")
    for kind, params in LOCAL:
        index, _ = b.index(kind, None)
        got, _ = b.search(index, K, p, **params)
        s = measure.recall_split(got, b.truth, b.assigned, expanded, K).first()
        ties = measure.recall_ties(got, b.truth, K).first()
        t.add(f"{kind} {params or ''}".strip(), overall=s.overall, routed=s.routed, local=s.local, product=s.routed * s.local, tie_recall=ties.tie_recall)
    return t.df()


def e10b_probe_grid(spark: SparkSession, sf: str) -> DataFrame:
    """Global against local probes of the inverted local index."""
    b, t = _emb(spark, sf, 8), Table(spark)
    index, _ = b.index("IVF_FLAT", None)
    for p in (1, 2, 4, 8):
        for local in (1, 2, 4, 100):
            got, _ = b.search(index, K, p, probes=local)
            t.add(f"nprobe={p} local={local}", recall=measure.recall_value(got, b.truth, K))
    return t.df()


def e11_local_memory(spark: SparkSession, sf: str) -> DataFrame:
    b, t = _emb(spark, sf, 8), Table(spark)
    flat = None
    for kind in ("FLAT", "IVF_FLAT", "SQ8", "RBQ1", "RBQ4", "RBQ8", "HNSW", "HNSW_SQ"):
        index, built = b.index(kind, None)
        m = measure.memory(index).first()
        flat = flat or m.total_bytes
        t.add(kind, total_bytes=m.total_bytes, bytes_per_vector=m.total_bytes / b.n, reduction=flat / m.total_bytes, build_s=built)
    return t.df()


def e12_overhead(spark: SparkSession, sf: str) -> DataFrame:
    """One process against the relational path, raw and eight bits: build, search and recall at growing probe counts."""
    b, t = _emb(spark, sf), Table(spark)
    rows, qs = b.docs.orderBy("id").collect(), b.queries.orderBy("qid").collect()
    ids, x, q = np.array([r.id for r in rows]), np.array([r.vec for r in rows], np.float32), np.array([r.qvec for r in qs], np.float32)
    truth = {}
    for r in b.truth.where(F.col("rank") <= K).collect():
        truth.setdefault(r.qid, set()).add(r.id)
    for kind in ("FLAT", "RBQ8"):
        t0 = time.perf_counter()
        mono = baselines.Monolith(b.book, kind).fit(ids, x)
        t.add(f"{kind} monolith", build_s=time.perf_counter() - t0)
        index, built = b.index(kind, 16)
        t.add(f"{kind} distributed", build_s=built)
        for p in (2, 4, 8):
            t0 = time.perf_counter()
            i, _ = mono.search(q, K, p)
            took = time.perf_counter() - t0
            rec = np.mean([len(truth[r.qid] & set(x.tolist())) / len(truth[r.qid]) for r, x in zip(qs, i, strict=True)])
            t.add(f"{kind} monolith nprobe={p}", search_s=took, recall=rec)
            got, took = b.search(index, K, p)
            t.add(f"{kind} distributed nprobe={p}", search_s=took, recall=measure.recall_value(got, b.truth, K))
    return t.df()


def e13_attribution(spark: SparkSession, sf: str) -> DataFrame:
    """What each stage costs in recall at ten."""
    b = _emb(spark, sf)
    flat, _ = b.index("FLAT", None)
    whole, _ = b.index("RBQ8", None)
    cut, _ = b.index("RBQ8", 16)
    steps = [("exact", 1.0)]
    for label, index in (("cells", flat), ("8-bit codes", whole), ("segments", cut)):
        steps.append((label, measure.recall_value(b.search(index, K, 8)[0], b.truth, K)))
    via_sql = planner.similarity_topk(b.docs, b.queries, K, codebook=b.book, nprobe=8, index_type="RBQ8", segment_cap=16)
    steps.append(("declarative path", measure.recall_value(via_sql, b.truth, K)))
    df = measure.attribution(spark, steps)
    return df.select(F.concat_ws(" ", F.col("step").cast("string"), "stage").alias("config"), F.posexplode(F.array("recall", "loss")).alias("i", "value")).select("config", F.when(F.col("i") == 0, "recall").otherwise("loss_points").alias("metric"), "value")


def e14_breakdown(spark: SparkSession, sf: str) -> DataFrame:
    """Share of each step: route, build, route queries, probe, merge."""
    b, t = _expanded(spark, sf), Table(spark)
    spent = {}

    def step(label, f):
        with measure.observe(spark, label) as run:
            out = stored(f(), "e14")
        spent[label] = (run.total("run_s"), run.total("cpu_s"), run.wall)
        return out

    a = step("route documents", lambda: route.assign(b.docs, b.book))
    index = step("build", lambda: build.cells(a, "FLAT", cap=1000))
    x = step("route queries", lambda: route.expand(b.queries, b.book, 8))
    hits = step("probe", lambda: search.probe(x, index, K))
    step("merge", lambda: search.merge_topk(hits, K))
    total = sum(s[0] for s in spent.values()) or 1.0
    for label, (run_s, cpu, wall) in spent.items():
        t.add(label, share=run_s / total, task_s=run_s, jvm_cpu_s=cpu, wall_s=wall)
    t.add("amortised", per_query_s=cost.amortised(spent["route documents"][0] + spent["build"][0], (spent["probe"][0] + spent["merge"][0]) / b.m, 1000 * b.m), alone_s=total / b.m)
    return t.df()


def e15_summary(spark: SparkSession, sf: str) -> DataFrame:
    """One line for each of the four challenges: network, memory, composition, interface."""
    b, t = _emb(spark, sf), Table(spark)
    net = cost.network(100, 100_000, 512, 700_000, 50, n=700_000_000)
    t.add("network", codebook_bytes=net["codebook_once"], corpus_bytes=net["corpus_shuffle"], ratio=net["corpus_shuffle"] / net["codebook_once"])
    cells = measure.skew(b.assigned.groupBy("cell_id").agg(F.count("*").alias("n"))).first()
    index, _ = b.index("RBQ4", 16)
    t.add("memory", largest_cell=cells.largest, largest_segment=index.agg(F.max("n")).first()[0], peak_bytes=measure.memory(index).first().peak_segment_bytes)
    d = planner.similarity_topk(vectors.emb(spark, sf), b.queries, K, codebook=b.book, nprobe=20, filter="label = 3")
    t.add("composition", mean_yield=measure.yields(d, b.queries, K).first().mean_yield)
    one, two = (measure.sql_complexity(x) for x in (planner.LEVEL1_SQL, planner.LEVEL2_SQL))
    t.add("interface", lines_functions=one["lines"], lines_declarative=two["lines"], blocks_functions=one["blocks"], blocks_declarative=two["blocks"])
    return t.df()


def _recall_of_every_probe_count(b: Bench, *ks: int) -> DataFrame:
    """(config, metric, value): recall of the raw index at each depth and every probe count. A true neighbour is found as soon as its
    cell is probed, since raw cells are searched exactly; so its cell's place among the query's cells, nearest first, tells
    from which count on it is found, and no search is run for each count. Places are counted where the query lies."""
    router, cells = route.Router(b.book, "auto", b.spark), b.book.k
    order = np.argsort(b.book.cell_ids)
    labels = np.asarray(b.book.cell_ids)[order]

    def run(batches):
        for batch in batches:
            step = max(1, (1 << 20) // cells)
            for at in range(0, batch.num_rows, step):
                part = batch.slice(at, step)
                near = part.column("near")
                found, _ = router(arrays.matrix(part.column("qvec"), np.float64), cells)
                place = np.full((len(found), cells), cells)
                np.put_along_axis(place, order[np.searchsorted(labels, found)], np.broadcast_to(np.arange(found.shape[1]), found.shape), 1)
                flat = near.flatten()
                row = np.repeat(np.arange(len(found)), np.asarray(near.value_lengths()))
                rank, own = (np.asarray(flat.field(c)) for c in ("rank", "cell_id"))
                first = place[row, order[np.searchsorted(labels, own)]]
                for k in ks:
                    top = rank <= k
                    want = np.bincount(row[top], minlength=len(found))
                    share = np.bincount(first[top], weights=1.0 / want[row[top]], minlength=cells + 1)
                    live = np.flatnonzero(share)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(live), k)), pa.array(live), pa.array(share[live])], ["k", "place", "share"])

    truth = b.truth.join(b.assigned.select("id", "cell_id"), "id").groupBy("qid").agg(F.collect_list(F.struct("rank", "cell_id")).alias("near"))
    shares = map_arrow(b.queries.join(truth, "qid").select("qvec", "near"), run, "k long, place long, share double").groupBy("k", "place").agg(F.sum("share").alias("share"))
    every = b.spark.range(cells).select(F.col("id").alias("place")).crossJoin(b.spark.createDataFrame([(k,) for k in ks], "k long"))
    w = Window.partitionBy("k").orderBy("place").rowsBetween(Window.unboundedPreceding, 0)
    grown = every.join(shares, ["k", "place"], "left").select("k", "place", (F.sum(F.coalesce("share", F.lit(0.0))).over(w) / b.m).alias("value"))
    return grown.select(F.concat(F.lit("nprobe="), F.col("place") + 1).alias("config"), F.concat(F.lit("recall_at_"), "k").alias("metric"), "value")


def f7a_nprobe_recall(spark: SparkSession, sf: str) -> DataFrame:
    """Recall at several depths over every probe count, on a codebook with small cells."""
    return _recall_of_every_probe_count(_emb(spark, sf, max(8, vectors.emb(spark, sf).count() // 12)), 1, 10, 50, 100)


def f7b_nprobe_time(spark: SparkSession, sf: str) -> DataFrame:
    b, t = _expanded(spark, sf), Table(spark)
    for kind in ("FLAT", "RBQ4", "RBQ8"):
        index, _ = b.index(kind, 1000)
        for p in (1, 4, 16, 32):
            with measure.observe(spark) as run:
                _, took = b.search(index, K, p)
            t.add(f"{kind} nprobe={p}", search_s=took, task_s=run.total("run_s"), scanned=cost.per_query_work(b.n, b.book.k, p))
    return t.df()


def r_graph_routing(spark: SparkSession, sf: str) -> DataFrame:
    """Routers over the whole corpus: share of the true eight nearest cells found, distances computed against all cells,
    time in the router, and recall of the search behind them."""
    b, t = _expanded(spark, sf, 10, 256, K), Table(spark)
    index, _ = b.index("FLAT", 1000)
    kinds = ("exact", "graph", "tree")
    routers = {kind: route.Router(b.book, kind, spark, ef_search=32) for kind in kinds}

    def run(batches):
        # a block is measured against all cells once for all routers, and by each router once
        for batch in batches:
            if not batch.num_rows:
                continue
            x = arrays.matrix(batch.column("vec"), np.float64)
            want = None
            rows = []
            for kind in kinds:
                t0 = time.perf_counter()
                got, _, work = routers[kind].counted(x, 8)
                took = time.perf_counter() - t0
                want = got if want is None else want
                # no cell comes twice in a row, so equal pairs count what is common
                found = sum(int((got == want[:, c : c + 1]).sum()) for c in range(want.shape[1]))
                rows.append((kind, float(found), float(len(x)), took, float(work)))
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows, strict=True)], ["kind", "found", "rows", "took", "work"])

    tried = map_arrow(b.docs.select("vec"), run, "kind string, found double, rows double, took double, work double").groupBy("kind").agg(*[F.sum(c).alias(c) for c in ("found", "rows", "took", "work")])
    sums = {r.kind: r for r in tried.collect()}  # a row for each router
    for kind in kinds:
        s, res = sums[kind], search.run(b.queries, index, b.book, K, 8, router=kind)
        share = s.work / (s.rows * b.book.k) if kind == "graph" else None
        t.add(kind, cells_found=s.found / (8 * s.rows), route_s=s.took, recall=measure.recall_value(res, b.truth, K), distances_share=share)
    return t.df()


def e_codebook_quality(spark: SparkSession, sf: str) -> DataFrame:
    """The largest lever of recall: cells, training rows, rounds and start, at one probed share."""
    t = Table(spark)
    _small_batches(spark)
    e, q = stored(vectors.expanded(spark, sf, 10), "ecq"), vectors.emb_queries(spark, sf)
    truth = stored(baselines.brute_force(q, e, K), "ecq-truth")

    def trial(label: str, book: Codebook) -> None:
        # the distance to the own cell is averaged while rows pass into the build: they are routed once
        seen = Observation()
        routed = route.assign(e, book, with_dist=True).observe(seen, F.avg("cell_dist").alias("mean_distance"))
        index = stored(build.cells(routed, "FLAT"), "ecq-index")
        r = search.run(q, index, book, K, max(1, book.k // 16))
        t.add(label, recall=measure.recall_value(r, truth, K), mean_distance=seen.get["mean_distance"])

    for k in (16, 64):
        trial(f"cells={k}", codebook.train(e, k, iters=4))
    for n in (200, 2000):
        trial(f"rows={n}", codebook.train(e, 32, sample=n, iters=4))
    for i in (0, 1, 8):
        trial(f"rounds={i}", codebook.train(e, 32, iters=i))
    for init in ("spread", "sample", "parallel"):
        trial(f"start={init}", codebook.train(e, 32, iters=3, init=init))
    trial("mllib", codebook.train_mllib(e, 32, iters=4))
    trial("two levels", codebook.train_tree(e, 6, 6, iters=4)[0])
    return t.df()


def quant_center(spark: SparkSession, sf: str) -> DataFrame:
    """The centre that codes are taken around: segment (one pass), cell (two passes), global centroid (before any exchange)."""
    b, t = _emb(spark, sf), Table(spark)
    for label in ("segment", "cell", "codebook"):
        t0 = time.perf_counter()
        made = build.cells(b.assigned, "RBQ4", cap=16) if label == "segment" else build.two_pass_cells(b.assigned, b.book, "RBQ4", cap=16, quant_center=label)
        index = stored(made, "qc")
        built = time.perf_counter() - t0
        got, _ = b.search(index, K, 20)
        t.add(label, recall=measure.recall_value(got, b.truth, K), build_s=built)
    return t.df()


def queries() -> dict:
    fs = [
        e2_bitwidth, e3_segment_size, e4_dist_vs_mono, e5_skew, e6_yield, e7_selectivity, e7b_correlated, e8_workloads, e9_scaling, e9_network, e10_local_recall, e10b_probe_grid, e11_local_memory,
        e12_overhead, e13_attribution, e14_breakdown, e15_summary, f7a_nprobe_recall, f7b_nprobe_time, r_graph_routing, e_codebook_quality, quant_center,
    ]
    return {f.__name__: f for f in fs}
