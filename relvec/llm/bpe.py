"""BPE encoding of long unsplit text by tree concatenation, and decoding.

Text is encoded whole, without a splitting pattern: merges may run across words. A long text is cut into segments that
are encoded in parallel; neighbouring token sequences are joined pairwise, level by level. At a join, the last and first
w tokens are put back to text and encoded anew; if that starts with the token that begins the window on the left and
ends with the one that ends it on the right, the window agrees with both sides and the join is exact: in a rank-merged
BPE a sequence is the encoding of its text if and only if each adjacent pair encodes to itself, and every adjacent pair
now lies within one true encoding. Else the window doubles; at worst it covers both sides.

Defined cases: null text gives null tokens, empty text an empty list; a null doc_id stays null; repeated rows are
encoded alike; an empty table gives an empty result; other columns are kept by `encode` and `decode`, whatever their names:
the result column is named by `out`, and a column of that name in the input is an error. The text of any length is encoded
whole: SEGMENT_BYTES chooses only where, the tokens are the same.
"""

from __future__ import annotations

import base64
import os
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from relvec.llm import textops as tx

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
#: Texts over this many bytes are cut and encoded in parallel.
SEGMENT_BYTES = 16_384
WINDOW = 8


@lru_cache(maxsize=4)
def codec(path: str):
    """The encoder and the bytes of each token."""
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
    enc = tiktoken.Encoding(os.path.basename(path), pat_str=r"(?s).+", mergeable_ranks=ranks, special_tokens={})
    table = [b""] * (max(ranks.values()) + 1)
    for token, i in ranks.items():
        table[i] = token
    return enc, table


def encode_piece(path: str, raw: bytes) -> list[int]:
    return codec(path)[0]._encode_single_piece(raw) if raw else []


def lists(col: pa.Array) -> list[list[int]]:
    """The rows of a list column without nulls; far quicker than to_pylist, which makes a scalar of every token."""
    ends = np.asarray(col.offsets)
    flat = np.asarray(col.values)
    return [flat[a:b].tolist() for a, b in zip(ends[:-1], ends[1:], strict=True)]


@lru_cache(maxsize=4)
def byte_table(path: str) -> pa.Array:
    return pa.array(codec(path)[1], pa.binary())


def decode_lists(path: str, col: pa.Array) -> pa.Array:
    """The text of each token list, null for null: the bytes of all tokens are gathered side by side, and rows are cut from them."""
    raw = byte_table(path).take(col.flatten())
    lengths = np.asarray(pc.fill_null(pc.list_value_length(col), 0)).astype(np.int64)
    # a gathered array starts at the first byte of its buffer
    edges = np.frombuffer(raw.buffers()[1], np.int32)[: len(raw) + 1][np.concatenate([[0], np.cumsum(lengths)])]
    valid = None if not col.null_count else pa.array(np.asarray(col.is_valid()), pa.bool_()).buffers()[1]
    text = pa.Array.from_buffers(pa.string(), len(col), [valid, pa.py_buffer(np.ascontiguousarray(edges)), raw.buffers()[2]])
    try:
        text.validate(full=True)
        return text
    except pa.ArrowInvalid:
        return pa.array([None if r is None else r.decode("utf-8", "replace") for r in text.cast(pa.binary()).to_pylist()], pa.string())


def decode_ids(path: str, ids) -> bytes:
    table = codec(path)[1]
    return b"".join([table[i] for i in ids])


def join_tokens(path: str, left: list[int], right: list[int], window: int = WINDOW) -> list[int]:
    """The exact encoding of two neighbouring texts from their encodings."""
    if not left or not right:
        return left + right
    w = window
    while True:
        a, b = min(w, len(left)), min(w, len(right))
        again = encode_piece(path, decode_ids(path, left[-a:] + right[:b]))
        # a side that the window covers whole has nothing beyond it to agree with
        if (a == len(left) or again[0] == left[-a]) and (b == len(right) or again[-1] == right[b - 1]):
            return left[:-a] + again + right[b:]
        w *= 2


def join_all(path: str, parts: list[list[int]], window: int = WINDOW) -> list[int]:
    """Pairwise, level by level."""
    while len(parts) > 1:
        parts = [join_tokens(path, parts[i], parts[i + 1], window) if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
    return parts[0] if parts else []


def cut(raw: bytes, size: int) -> list[bytes]:
    """Segments by repeated halving until none is over size: the tree's leaves. Cuts fall on any byte; merges are made good at joins."""
    if len(raw) <= size:
        return [raw]
    mid = len(raw) // 2
    return cut(raw[:mid], size) + cut(raw[mid:], size)


def encode(docs: DataFrame, out: str = "token_ids", vocabulary: str = VOCABULARY, segment_bytes: int = SEGMENT_BYTES, window: int = WINDOW) -> DataFrame:
    """docs with an array<int> column of tokens. Short texts are encoded where they lie, with no shuffle; only the text of
    long ones is cut, spread over the cluster and gathered again as tokens."""
    if out in docs.columns:
        raise ValueError(f"column {out} exists")
    schema = T.StructType([*docs.schema.fields, T.StructField(out, T.ArrayType(T.IntegerType()))])
    if "text" not in docs.columns:
        raise ValueError("docs need a text column")

    def short(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tx.pieces(batch, "text", 1 << 20):
                ids = [None if t is None else encode_piece(vocabulary, t.encode()) for t in part.column("text").to_pylist()]
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(ids, pa.list_(pa.int32()))], [*part.schema.names, out])

    size = F.coalesce(F.octet_length("text"), F.lit(0))
    here = tx.map_arrow(docs.where(size <= segment_bytes), short, schema)

    long_ = docs.where(size > segment_bytes)
    # one struct carries all other columns past the cut, whatever their names
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    packed = long_.select(F.monotonically_increasing_id().alias("k"), row.alias("row"), F.col("text").cast("binary").alias("raw"))
    # the leaves of the halving tree: as many equal cuts as the least power of two that leaves none over segment_bytes
    leaves = F.pow(F.lit(2.0), F.ceil(F.log2(F.octet_length("raw") / F.lit(float(segment_bytes))))).cast("long")
    numbered = packed.select("k", "row", "raw", leaves.alias("leaves"), F.explode(F.sequence(F.lit(0).cast("long"), leaves - 1)).alias("seg"))
    edge = lambda i: F.floor(i * F.octet_length("raw") / F.col("leaves")).cast("int")
    part = F.substring("raw", edge(F.col("seg")) + 1, edge(F.col("seg") + 1) - edge(F.col("seg")))
    row_type = packed.schema["row"].dataType.simpleString()
    spread = numbered.select("k", "seg", part.alias("part"), F.when(F.col("seg") == 0, F.col("row")).alias("row")).repartition("k", "seg")

    def some(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = [encode_piece(vocabulary, p) for p in batch.column("part").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("k"), batch.column("seg"), pa.array(ids, pa.list_(pa.int32())), batch.column("row")], ["k", "seg", "ids", "row"])

    encoded = tx.map_arrow(spread, some, f"k long, seg long, ids array<int>, row {row_type}")
    gathered = encoded.groupBy("k").agg(F.sort_array(F.collect_list(F.struct("seg", "ids"))).alias("parts"), F.first("row", ignorenulls=True).alias("row"))

    def joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                ids = join_all(vocabulary, lists(batch.column("parts")[i].values.field("ids")), window)
                yield pa.RecordBatch.from_arrays([batch.column("row").slice(i, 1), pa.array([ids], pa.list_(pa.int32()))], ["row", out])

    whole = tx.map_arrow(gathered.select("parts", "row"), joined, f"row {row_type}, {out} array<int>")
    there = whole.select(*[F.col("row").getField(c).alias(c) for c in docs.columns], out)
    return here.unionByName(there)


def decode(tokens: DataFrame, column: str = "token_ids", out: str = "decoded", vocabulary: str = VOCABULARY) -> DataFrame:
    """tokens with the text of each token list; null stays null. Bytes that are no UTF-8 (a list cut inside a character) become U+FFFD."""
    if out in tokens.columns:
        raise ValueError(f"column {out} exists")
    schema = T.StructType([*tokens.schema.fields, T.StructField(out, T.StringType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in runs(batch, column):
                yield pa.RecordBatch.from_arrays([*part.columns, decode_lists(vocabulary, part.column(column))], [*part.schema.names, out])

    return tx.map_arrow(tokens, run, schema)


def runs(batch: pa.RecordBatch, column: str, most: int = 1 << 18) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows of about `most` tokens, so that memory stays bounded."""
    ends = np.cumsum(np.asarray(pc.fill_null(pc.list_value_length(batch.column(column)), 0)), dtype=np.int64)
    at = 0
    while at < batch.num_rows:
        to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + most, side="right")))
        yield batch.slice(at, to - at)
        at = to


