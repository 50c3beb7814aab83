"""Mixing sources to target weights over fixed-length token blocks.

1. Pack: the tokens of each source form one stream, documents in the order of a hash of doc_id; the stream is cut
   into blocks of `block_tokens`. A token is a word with the white space after it (white space before the first word
   belongs to that word), so a document's tokens put together are its text. The last, shorter block of a source stays.
2. Draw: output shard s takes `per_shard` slots; a multinomial draw (seeded by shard) says how many come from each
   source. Running sums over the shards number the draws of a source 0, 1, 2, ...
3. Map: draw number i of a source with n blocks is epoch i div n and place i mod n; a Feistel permutation of [0, n),
   keyed by seed, source and epoch, gives the block index. Each epoch thus uses every block of the source once.
4. Join: slots meet blocks on (source, block index).

Positions come from a two-level running sum: hash buckets of a bounded expected size are summed first, then documents of a
bucket are read in order behind a marker row that holds the bucket's first token number. No task holds a whole source, and
text moves twice, to its bucket and to its block; the plan is the same at every size.

Defined cases: rows with null or empty text or null doc_id give no tokens; a null source is a source of its own; rows
that repeat a doc_id are documents of their own; empty tables give empty results; other columns are ignored, also those
named like the ones made here. A very long document is cut into blocks like any other. A source that weights name but that
has no block gets no slots: weights are normalised over the sources that have blocks.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from relvec.llm import textops as tx
from relvec.session import stored

BLOCK_TOKENS, PER_SHARD, SEED = 512, 256, 17
#: Stands between two documents of a block, so that their words do not run together.
SEPARATOR = "\n"
#: Text that a Python worker cuts at a time.
PIECE_BYTES = 1 << 20
#: Documents in a bucket of the running sum.
BUCKET_DOCS = 20_000
#: Standard deviations by which the expected draws of a source exceed its blocks.
MARGIN = 4
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def token_starts(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Byte buffer, row byte offsets, token start bytes, and row offsets into these. Only ASCII white space cuts."""
    texts = texts.cast(pa.large_binary())
    n = len(texts)
    offs = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + n + 1]
    buf = texts.buffers()[2]
    data = np.frombuffer(buf, np.uint8) if buf is not None else np.zeros(0, np.uint8)
    body = data[offs[0] : offs[-1]]
    space = _SPACE[body]
    begin = ~space
    begin[1:] &= space[:-1]
    rel = offs - offs[0]
    # a row begins anew, whatever the row before it in the batch ended with
    heads = rel[:-1][np.diff(rel) > 0]
    begin[heads] = ~space[heads]
    # the first word of a row starts at the row's start, so that leading white space stays with it
    at = np.flatnonzero(begin)
    row = np.searchsorted(rel, at, side="right") - 1
    inner = at > rel[row]
    blank = np.array([], np.int64)
    firsts = rel[:-1][np.diff(rel) > 0]
    lead = np.zeros(len(at), bool)
    first_word = np.append(True, row[1:] != row[:-1]) if len(row) else np.zeros(0, bool)
    lead[first_word] = True
    starts = np.unique(np.concatenate([at[inner & ~lead], firsts, blank]))
    return body, rel, starts, np.searchsorted(starts, rel)


def source_text(source):
    """A column that is never null and differs for each source, null included; `source_of` gives the source again."""
    return F.when(source.isNull(), F.lit("n")).otherwise(F.concat(F.lit("s"), source))


def source_of(key):
    return F.when(key != "n", F.substring(key, 2, 1 << 30))


def _usable(docs: DataFrame) -> DataFrame:
    return docs.where("doc_id is not null and text is not null and text <> ''")


def _order(seed: int):
    return F.xxhash64(F.lit(seed), "doc_id")


def _counted(docs: DataFrame, seed: int) -> DataFrame:
    """(key, h, n): source key, order hash and token count of each document; no text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tx.pieces(batch, "text", PIECE_BYTES):
                _, _, _, per = token_starts(tx.text_column(part, "text"))
                yield pa.RecordBatch.from_arrays([part.column("key"), part.column("h"), pa.array(np.diff(per))], ["key", "h", "n"])

    rows = _usable(docs).select(source_text(F.col("source")).alias("key"), _order(seed).alias("h"), "text")
    return tx.map_arrow(rows, run, "key string, h long, n long")


def _bucket(buckets: int):
    return F.pmod(F.shiftright("h", 17), F.lit(buckets))


def bucket_starts(counted: DataFrame, buckets: int) -> DataFrame:
    """(key, bucket, first): the first token number of each bucket in its source's stream."""
    sums = counted.groupBy("key", _bucket(buckets).alias("bucket")).agg(F.sum("n").alias("n"))
    before = Window.partitionBy("key").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    return sums.select("key", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))


def block_pieces(docs: DataFrame, starts: DataFrame, buckets: int, block_tokens: int, seed: int = SEED, carry: tuple[str, ...] = ()) -> DataFrame:
    """One row for each (document, block) overlap: key, block, at (first token), n_tokens, doc_id, piece, carried columns."""
    kinds = dict(docs.dtypes)
    kept = [F.col(c).alias(f"c{i}") for i, c in enumerate(carry)]
    text = _usable(docs).select(source_text(F.col("source")).alias("key"), _order(seed).alias("h"), F.lit(None).cast("long").alias("first"), F.col("doc_id").cast("long").alias("doc_id"), "text", *kept)
    text = text.withColumn("bucket", _bucket(buckets))
    marks = starts.select("key", F.lit(None).cast("long").alias("h"), "first", F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("string").alias("text"),
                          *[F.lit(None).cast(kinds[c]).alias(f"c{i}") for i, c in enumerate(carry)], "bucket")
    ties = [f"c{i}" for i, c in enumerate(carry) if not kinds[c].startswith("map")]
    stream = text.unionByName(marks).repartition("key", "bucket").sortWithinPartitions("key", "bucket", F.col("first").asc_nulls_last(), "h", "doc_id", "text", *ties)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state = 0  # the next token's number in the bucket being read
        for batch in batches:
            for part in tx.pieces(batch, "text", PIECE_BYTES):
                body, rel, begin, per = token_starts(tx.text_column(part, "text"))
                n = np.diff(per)
                before = np.cumsum(n) - n
                mark = np.asarray(part.column("first").is_valid())
                first = np.asarray(pc.fill_null(part.column("first"), 0))
                # each row counts on from the last marker, or from the state where none came yet
                last = np.maximum.accumulate(np.where(mark, np.arange(len(n)), -1))
                at = np.where(last >= 0, first[last] - before[last], state) + before
                state = int(at[-1] + n[-1])
                row = np.repeat(np.arange(len(n)), n)
                token = np.arange(len(row))
                place = at[row] + token - per[row]
                cut = np.flatnonzero((token == per[row]) | (place % block_tokens == 0))
                if not len(cut):
                    continue
                # pieces follow one another without a gap: their bytes are the batch's text as it lies
                edge = np.append(begin[cut], rel[-1]).astype(np.int64)
                piece = pa.LargeStringArray.from_buffers(len(cut), pa.py_buffer(edge), pa.py_buffer(np.ascontiguousarray(body))).cast(pa.string())
                rows = pa.array(row[cut])
                cols = [part.column("key").take(rows), pa.array(place[cut] // block_tokens), pa.array(place[cut]), pa.array(np.diff(np.append(cut, len(row))).astype(np.int32)),
                        part.column("doc_id").take(rows), piece, *[part.column(f"c{i}").take(rows) for i in range(len(carry))]]
                yield pa.RecordBatch.from_arrays(cols, ["key", "block", "at", "n_tokens", "doc_id", "piece", *carry])

    return tx.map_arrow(stream, run, f"key string, block long, at long, n_tokens int, doc_id long, piece string{''.join(f', {c} {kinds[c]}' for c in carry)}")


def permute(index: np.ndarray, n: np.ndarray, key: np.ndarray) -> np.ndarray:
    """A pseudorandom permutation of [0, n) for each key: four Feistel rounds on the next even power of two, walked until inside."""
    index, n, key = index.astype(np.uint64), n.astype(np.uint64), key.astype(np.uint64)
    half = np.maximum(1, np.ceil(np.ceil(np.log2(np.maximum(n.astype(float), 2))) / 2)).astype(np.uint64)
    mask = (np.uint64(1) << half) - np.uint64(1)
    x, todo = index.copy(), np.ones(len(index), bool)
    while todo.any():
        left, right = x[todo] >> half[todo], x[todo] & mask[todo]
        for r in range(4):
            left, right = right, left ^ (tx.mix(right + tx.mix(key[todo] + np.uint64(r + 1))) & mask[todo])
        x[todo] = (left << half[todo]) | right
        todo[todo] = x[todo] >= n[todo]
    return x.astype(np.int64)


def source_key(source: str | None, epoch: int, seed: int) -> int:
    return zlib.crc32(f"{seed}|{source}|{epoch}".encode()) + (epoch << 32)


def draw_slots(blocks: DataFrame, weights: dict[str | None, float], shards: int, per_shard: int, seed: int = SEED) -> DataFrame:
    """(shard, slot, source, epoch, block) from the block counts (source, blocks) and normalised target weights. Only
    sources that a shard really draws make rows, at most per_shard of them."""
    spark = blocks.sparkSession
    sizes = {r["source"]: int(r["blocks"]) for r in blocks.select("source", "blocks").collect() if r["blocks"]}  # one row a source
    live = sorted((s for s in sizes if weights.get(s, 0) > 0), key=lambda s: (s is None, s or ""))
    total = sum(weights[s] for s in live)
    if not live or not total:
        return spark.createDataFrame([], "shard long, slot long, source string, epoch long, block long")
    p = np.array([weights[s] / total for s in live])
    n = np.array([sizes[s] for s in live])

    def counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for s in batch.column("id").to_pylist():
                got = np.random.default_rng([seed, s]).multinomial(per_shard, p)
                k = np.flatnonzero(got)
                c = got[k]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(k), s)), pa.array(k.astype(np.int32)), pa.array(c), pa.array(np.cumsum(c) - c)], ["shard", "k", "c", "slot0"])

    drawn = tx.map_arrow(spark.range(shards), counts, "shard long, k int, c long, slot0 long").withColumn("g", F.expr("shard div 4096"))
    per = drawn.groupBy("k", "g").agg(F.sum("c").alias("gc"))
    base = per.select("k", "g", F.coalesce(F.sum("gc").over(Window.partitionBy("k").orderBy("g").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    run = Window.partitionBy("k", "g").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    begun = drawn.withColumn("b", F.coalesce(F.sum("c").over(run), F.lit(0))).join(base.hint("merge"), ["k", "g"])

    def expand(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = pa.array(live, pa.string())
        for batch in batches:
            k, c, at, shard, slot = (np.asarray(batch.column(x)) for x in ("k", "c", "at", "shard", "slot0"))
            inside = np.arange(c.sum()) - np.repeat(np.cumsum(c) - c, c)
            k, shard, i = np.repeat(k, c), np.repeat(shard, c), np.repeat(at, c) + inside
            if not len(k):
                continue
            epoch, place = i // n[k], i % n[k]
            pairs, back = np.unique(np.stack([k, epoch]), axis=1, return_inverse=True)
            keys = np.array([source_key(live[int(a)], int(e), seed) for a, e in pairs.T], np.uint64)[back.ravel()]
            # slots of a shard are shuffled too, so that its sources interleave
            slot = permute(np.repeat(slot, c) + inside, np.full(len(k), per_shard), shard.astype(np.uint64) + np.uint64(seed))
            yield pa.RecordBatch.from_arrays([pa.array(shard), pa.array(slot), names.take(pa.array(k)), pa.array(epoch), pa.array(permute(place, n[k], keys))], ["shard", "slot", "source", "epoch", "block"])

    rows = begun.select("shard", "k", "c", (F.col("base") + F.col("b")).alias("at"), "slot0")
    return tx.map_arrow(rows, expand, "shard long, slot long, source string, epoch long, block long")


def tempered(blocks: DataFrame, power: float = 0.7) -> dict[str | None, float]:
    """Target weights in proportion to a power of each source's size: the usual evening out of large and small sources."""
    return {r["source"]: float(r["tokens"]) ** power for r in blocks.collect()}


def epoch_shards(blocks: DataFrame, weights: dict[str | None, float], per_shard: int) -> int:
    """The least number of shards that draws every block of every weighted source at least once, but for about one source in 30,000."""
    rows = [(int(r["blocks"]), weights.get(r["source"], 0)) for r in blocks.collect() if r["blocks"]]  # one row a source
    rows = [(n, w) for n, w in rows if w > 0]
    total = sum(w for _, w in rows)
    most = 0
    for n, w in rows:
        p = w / total
        # the draws of a source are binomial: their mean less MARGIN deviations must reach n
        root = (MARGIN * math.sqrt(1 - p) + math.sqrt(MARGIN**2 * (1 - p) + 4 * n)) / 2
        most = max(most, math.ceil((root**2 if p < 1 else n) / p / per_shard))
    return most


def _drawn(docs: DataFrame, weights: dict[str | None, float] | None, block_tokens: int, per_shard: int, shards: int | None, seed: int, carry: tuple[str, ...]) -> tuple[DataFrame, DataFrame]:
    """The pieces of the blocks, and (key, block, places) of the blocks drawn."""
    counted = stored(_counted(docs, seed), "mix-counts")
    sizes = counted.groupBy("key").agg(F.sum("n").alias("tokens"), F.count("*").alias("docs")).withColumn("blocks", F.ceil(F.col("tokens") / block_tokens).cast("long"))
    sizes = stored(sizes.select(source_of(F.col("key")).alias("source"), "tokens", "docs", "blocks"), "mix-sizes")
    buckets = max(1, -(-(sizes.agg(F.sum("docs")).first()[0] or 0) // BUCKET_DOCS))
    weights = weights if weights is not None else tempered(sizes)
    if shards is None:
        shards = epoch_shards(sizes, weights, per_shard)
    slots = stored(draw_slots(sizes, weights, shards, per_shard, seed), "mix-slots")
    need = slots.groupBy(source_text(F.col("source")).alias("key"), "block").agg(F.collect_list(F.struct("shard", "slot", "epoch")).alias("places"))
    # merge at every size: the planner would broadcast small inputs and shuffle large ones
    return block_pieces(docs, bucket_starts(counted, buckets), buckets, block_tokens, seed, carry), need.hint("merge")


def mix(docs: DataFrame, weights: dict[str | None, float] | None = None, block_tokens: int = BLOCK_TOKENS, per_shard: int = PER_SHARD,
        shards: int | None = None, seed: int = SEED, carry: tuple[str, ...] = ()) -> DataFrame:
    """(shard, slot, source, epoch, block, n_tokens, doc_ids, text[, the first document's carried columns]).

    shards: by default `epoch_shards`, so that no block stays undrawn. weights: by default `tempered`.
    """
    parts, need = _drawn(docs, weights, block_tokens, per_shard, shards, seed, carry)
    # the join finds the blocks where the grouping has put them
    blocks = parts.groupBy("key", "block").agg(F.sort_array(F.collect_list(F.struct("at", "doc_id", "n_tokens", "piece", *carry))).alias("p"))
    met = blocks.join(need, ["key", "block"])
    return (
        met.select(source_of(F.col("key")).alias("source"), "block", "p", F.explode("places").alias("x"))
        .select("x.shard", "x.slot", "source", "x.epoch", "block", F.aggregate("p.n_tokens", F.lit(0), lambda s, v: s + v).alias("n_tokens"),
                F.col("p.doc_id").alias("doc_ids"), F.concat_ws(SEPARATOR, "p.piece").alias("text"), *[F.col("p")[0][c].alias(c) for c in carry])
    )


def mix_pieces(docs: DataFrame, weights: dict[str | None, float] | None = None, block_tokens: int = BLOCK_TOKENS, per_shard: int = PER_SHARD,
               shards: int | None = None, seed: int = SEED, carry: tuple[str, ...] = ()) -> DataFrame:
    """(shard, slot, source, epoch, block, at, n_tokens, doc_id, text, carried columns): the drawn blocks of `mix`, a row for each
    document's piece. Pieces of a slot in the order of `at` are the block; each keeps its own document's columns."""
    parts, need = _drawn(docs, weights, block_tokens, per_shard, shards, seed, carry)
    met = parts.join(need, ["key", "block"])
    return met.select(source_of(F.col("key")).alias("source"), "block", "at", "n_tokens", "doc_id", F.col("piece").alias("text"), *carry, F.explode("places").alias("x")).select(
        "x.shard", "x.slot", "source", "x.epoch", "block", "at", "n_tokens", "doc_id", "text", *carry
    )
