"""The declarative level: similarity_topk as a logical node, three rewrite rules, and its SQL form.

Logical nodes say what is computed; the rules turn a search into label -> pack -> join -> probe -> merge, add the hash
distribution by cell, and choose between building the index on the fly and scanning a stored one. `to_df` emits ordinary
DataFrame operators, so Catalyst plans the rest; both levels give the same plan.
"""

from __future__ import annotations

import re
import uuid
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from relvec.operators import build, codebook, localindex, route, search, store
from relvec.operators.codebook import Codebook
from relvec.session import ship, stored


@dataclass(frozen=True)
class Search:
    """What the caller asks for."""

    documents: DataFrame
    queries: DataFrame
    top_k: int
    book: Codebook | None = None
    index_table: str | None = None
    nprobe: int = 50
    index_type: str = "FLAT"
    metric: str = "l2"
    segment_cap: int | None = build.CAP
    predicate: Column | str | None = None
    router: str = "auto"
    layout: str = "by_cell"
    params: dict = field(default_factory=dict)


@dataclass(frozen=True)
class Route:
    source: str  # documents or queries
    probes: int


@dataclass(frozen=True)
class Pack:
    child: Route
    distribute_by: tuple[str, ...] = ()


@dataclass(frozen=True)
class Scan:
    table: str
    distribute_by: tuple[str, ...] = ()


@dataclass(frozen=True)
class Probe:
    index: Pack | Scan
    queries: Route
    distribute_by: tuple[str, ...] = ()


@dataclass(frozen=True)
class Merge:
    child: Probe
    k: int


def decompose(s: Search) -> Merge:
    """A search is documents labelled and packed, met by expanded queries, merged."""
    return Merge(Probe(Pack(Route("documents", 1)), Route("queries", s.nprobe)), s.top_k)


def choose_mode(plan: Merge, s: Search) -> Merge:
    """A named index replaces the build."""
    return replace(plan, child=replace(plan.child, index=Scan(s.index_table))) if s.index_table else plan


LAYOUTS = {"by_cell": ("cell_id",), "by_segment": ("cell_id", "seg_id")}


def distribute(plan: Merge, s: Search) -> Merge:
    """Both sides of the join live by cell, or by segment where a hot cell is to be spread; a stored index lies by cell."""
    if s.layout not in LAYOUTS:
        raise ValueError(f"layout {s.layout!r}")
    p = plan.child
    keys = LAYOUTS["by_cell"] if isinstance(p.index, Scan) else LAYOUTS[s.layout]
    return replace(plan, child=replace(p, index=replace(p.index, distribute_by=keys), distribute_by=keys))


def assemble(plan: Merge, s: Search) -> DataFrame:
    """DataFrame operators for a rewritten plan. Without a codebook, one is trained on the documents."""
    spark = s.queries.sparkSession
    docs = s.documents if s.predicate is None else s.documents.where(s.predicate)
    book = s.book
    if book is None:
        book = codebook.train(docs, codebook.default_k(docs.count()), s.metric, sample=1_000_000, iters=5)
    queries = s.queries.select("qid", "qvec")
    if not book.k:
        return spark.createDataFrame([], "qid long, id long, dist double, rank int")
    if isinstance(plan.child.index, Scan):
        if s.predicate is not None:
            raise ValueError("a stored index holds the rows it was built from; filter on the fly, or build one for the predicate")
        # which cells are probed is known before the scan: at most K ids, which the scan then skips by
        expanded = stored(route.expand(queries, book, plan.child.queries.probes, s.router), "probes")
        index = store.read(spark, plan.child.index.table, book, expanded)
        return search.merge_topk(search.probe(expanded, index, plan.k, s.params), plan.k)
    assigned = route.assign(docs.select("id", "vec"), book, s.router)
    spread = plan.child.distribute_by != ("cell_id",)
    if spread:
        assigned = stored(assigned, "routed")  # read twice: for the payloads and for the list of segments
    index = build.cells(assigned, s.index_type, s.metric, guarded_cap(s.segment_cap, book.dim, s.index_type), s.params, "by_segment" if spread else "by_cell", book.version)
    expanded = route.expand(queries, book, plan.child.queries.probes, s.router)
    return search.merge_topk(search.probe(expanded, index, plan.k, s.params, by_segment=spread), plan.k)


def guarded_cap(cap: int | None, dim: int, index_type: str) -> int:
    """The segment cap, lowered where a payload would pass what a worker should hold; rows are split, none are left out."""
    most = build.max_cap(dim, index_type)
    if index_type.upper().startswith("HNSW"):
        most = min(most, localindex.MAX_GRAPH_ROWS)
    return most if cap is None else min(cap, most)


def similarity_topk(documents: DataFrame, queries: DataFrame, top_k: int, *, codebook: Codebook | None = None, index_table: str | None = None, nprobe: int = 50, index_type: str = "FLAT",
                    metric: str = "l2", segment_cap: int | None = build.CAP, filter: Column | str | None = None, router: str = "auto", layout: str = "by_cell", **params) -> DataFrame:
    """The top_k documents of each query: (qid, id, dist, rank). Segments are cut so that no payload passes build.MAX_PAYLOAD
    and no graph index localindex.MAX_GRAPH_ROWS rows, whatever the cap asked for."""
    if top_k < 1 or nprobe < 1:
        raise ValueError("top_k and nprobe must be positive")
    if codebook is not None:
        metric = codebook.metric
    s = Search(documents, queries, top_k, codebook, index_table, nprobe, index_type, metric, segment_cap, filter, router, layout, params)
    return assemble(distribute(choose_mode(decompose(s), s), s), s)


# level 1: scalar and aggregate functions for SQL


def register(spark: SparkSession, book: Codebook, k: int, nprobe: int, index_type: str = "FLAT", **params) -> None:
    """route_cell(vec) -> the nearest cell, for documents; route_cells(vec) -> array<struct<cell_id, cell_dist>> of nprobe
    cells, for queries; pack_cell(id, vec) -> binary; probe_cell(payload, qids, qvecs) -> hits. For hand-written plans."""
    ship(spark)
    router = route.Router(book, spark=spark)
    spark.udf.register("route_cell", route.cell_udf(router))
    spark.udf.register("route_cells", route.probe_udf(router, nprobe))
    spark.udf.register("pack_cell", build.pack_udf(index_type, book.metric, params))
    spark.udf.register("probe_cell", search.probe_udf(k, params))


LEVEL1_SQL = """
WITH placed AS (
  SELECT id, vec, coalesce(route_cell(vec), -1) AS cell_id
  FROM {docs}
),
numbered AS (
  SELECT id, vec, cell_id,
         floor((row_number() OVER (PARTITION BY cell_id ORDER BY id) - 1) / {cap}) AS seg_id
  FROM placed
),
packed AS (
  SELECT cell_id, seg_id, pack_cell(id, vec) AS payload
  FROM numbered
  GROUP BY cell_id, seg_id
),
fanned AS (
  SELECT qid, qvec, explode(route_cells(qvec)) AS hop
  FROM {queries}
),
gathered AS (
  SELECT hop.cell_id AS cell_id,
         sort_array(collect_list(struct(qid, qvec))) AS q
  FROM fanned
  GROUP BY hop.cell_id
),
hits AS (
  SELECT explode(probe_cell(p.payload, g.q.qid, g.q.qvec)) AS h
  FROM packed p
  JOIN gathered g ON p.cell_id = g.cell_id
),
ranked AS (
  SELECT h.qid AS qid, h.id AS id, h.dist AS dist,
         row_number() OVER (PARTITION BY h.qid ORDER BY h.dist, h.id) AS rank
  FROM hits
)
SELECT qid, id, dist, rank
FROM ranked
WHERE rank <= {k}
"""

LEVEL2_SQL = """
SELECT qid, id, dist, rank
FROM similarity_topk(
  documents => TABLE({docs}),
  queries => TABLE({queries}),
  top_k => {k})
"""

_CALL = re.compile(r"(?i)\bsimilarity_topk\s*\(")


def sql(spark: SparkSession, text: str, **named) -> DataFrame:
    """Spark SQL with calls FROM similarity_topk(documents => TABLE(x) | (subquery), queries => ..., top_k => 10, ...).

    Each call is replaced by a view over its planned DataFrame. `named` passes objects (codebook) by name."""
    out, at = "", 0
    while m := _CALL.search(text, at):
        end, depth, quote = m.end(), 1, None
        while depth:
            if end >= len(text):
                raise ValueError("similarity_topk( is not closed")
            c = text[end]
            if quote:
                quote = None if c == quote else quote
            elif c in "'\"`":
                quote = c
            else:
                depth += (c == "(") - (c == ")")
            end += 1
        args = _arguments(text[m.end() : end - 1])
        view = f"__topk_{uuid.uuid4().hex}"
        _call(spark, args, named).createOrReplaceTempView(view)
        out += text[at : m.start()] + view
        at = end
    return spark.sql(out + text[at:])


def _arguments(body: str) -> dict[str, str]:
    parts, depth, quote, start = [], 0, None, 0
    for i, c in enumerate(body):
        if quote:
            quote = None if c == quote else quote
        elif c in "'\"`":
            quote = c
        elif c in "()":
            depth += 1 if c == "(" else -1
        elif c == "," and not depth:
            parts.append(body[start:i])
            start = i + 1
    parts.append(body[start:])
    args = {}
    for p in parts:
        name, arrow, value = p.partition("=>")
        if not arrow:
            raise ValueError(f"argument {p.strip()!r} needs a name: name => value")
        args[name.strip().lower()] = value.strip()
    return args


def _relation(spark: SparkSession, value: str) -> DataFrame:
    inner = re.fullmatch(r"(?is)TABLE\s*\(\s*(.*?)\s*\)", value)
    body = inner.group(1) if inner else value.strip()
    body = body[1:-1].strip() if body.startswith("(") and body.endswith(")") else body
    return spark.sql(body) if re.match(r"(?i)(select|with)\b", body) else spark.table(body)


def _call(spark: SparkSession, args: dict[str, str], named: dict) -> DataFrame:
    docs, queries = (_relation(spark, args.pop(k)) for k in ("documents", "queries"))
    top_k = int(args.pop("top_k"))
    options: dict = {k: v for k, v in named.items() if v is not None}
    for k, v in args.items():
        if v[:1] in "'\"":
            options[k] = v[1:-1]
        elif v.lower() == "null":
            options[k] = None
        else:
            options[k] = int(v)
    return similarity_topk(docs, queries, top_k, **options)


def plan_shape(df: DataFrame) -> list[str]:
    """The physical operators of a plan, ids and names of columns removed: what two levels must share."""
    text = df._jdf.queryExecution().executedPlan().toString()
    names = []
    for line in text.splitlines():
        m = re.search(r"[A-Za-z]+", line.lstrip(" :+-*()0123456789"))
        if m:
            names.append(m.group())
    return [n for n in names if n not in ("Project", "InputAdapter", "WholeStageCodegen", "AdaptiveSparkPlan", "Initial", "Final", "Plan")]


def index_side_exchanges(df: DataFrame) -> int:
    """Exchanges between the packing aggregate and the join: the index data that a probe moves. Zero is the claim."""
    lines = df._jdf.queryExecution().executedPlan().toString().splitlines()
    depth = lambda l: len(l) - len(l.lstrip(" :+-|*"))
    count = 0
    for i, l in enumerate(lines):
        if "ArrowAggregatePython" not in l and "AggregateInPython" not in l:
            continue
        level = depth(l)
        for up in reversed(lines[:i]):
            if depth(up) < level:
                level = depth(up)
                if "Join" in up:
                    break
                count += "Exchange" in up
    return count


def default_book(docs: DataFrame, metric: str = "l2") -> Codebook:
    return codebook.train(docs, codebook.default_k(docs.count()), metric, iters=5)


def pre_build(docs: DataFrame, name: str, book: Codebook, index_type: str = "FLAT", cap: int = build.CAP, buckets: int = 8, streaming: bool = True, **params) -> None:
    """Route, pack and store an index under a table name."""
    assigned = route.assign(docs.select("id", "vec"), book)
    made = build.stream_segments(assigned, cap, index_type, book.metric, params, book.version) if streaming else build.cells(assigned, index_type, book.metric, cap, params, version=book.version)
    store.write(made.withColumn("cell_id", F.col("cell_id").cast("int")), name, book, buckets, cap)
