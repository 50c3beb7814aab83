"""Token ids in frequency-ranked, byte-aligned variable-length form with separate control bytes.

Ids are replaced by their rank in the corpus (most frequent first, ties by id), counted over all documents. A rank takes
one to four little-endian bytes; its length less one is two bits of a control byte, four tokens to a control byte,
lowest bits first. Control and data bytes are separate streams, so a decoder looks up four lengths at once in a table of
256 rows. Vocabulary tables (counts, ranks) are bounded by the vocabulary, whatever the corpus.

Texts are tokenised once, whole. The ids are written to shared storage as two-byte integers, so a vocabulary of over 65,536
tokens is refused, then counted, then encoded.

Defined cases: null text gives null control and data and null n_tokens; empty text gives empty streams and 0; a null
doc_id stays null; repeated rows are encoded alike; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import base64
import os
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relvec.llm import textops as tx
from relvec.session import stored

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
#: The public splitting pattern of this vocabulary.
PATTERN = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
_LENGTHS = (np.arange(256)[:, None] >> np.array([0, 2, 4, 6]) & 3) + 1


@lru_cache(maxsize=2)
def tokenizer(path: str):
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
    if max(ranks.values()) >= 1 << 16:
        raise ValueError("ids of this vocabulary take more than two bytes")
    enc = tiktoken.Encoding(os.path.basename(path) + "-split", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
    return enc, max(ranks.values()) + 1


def text_ids(path: str, text: str) -> bytes:
    """The ids of a text as two-byte integers."""
    return tokenizer(path)[0].encode_to_numpy(text, disallowed_special=()).astype("<u2").tobytes()


def token_table(docs: DataFrame, vocabulary: str = VOCABULARY) -> DataFrame:
    """(doc_id, ids binary)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tx.pieces(batch, "text", 1 << 20):
                ids = [None if t is None else text_ids(vocabulary, t) for t in part.column("text").to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), pa.array(ids, pa.binary())], ["doc_id", "ids"])

    return tx.map_arrow(docs.select("doc_id", "text"), run, "doc_id long, ids binary")


def rank_table(tokens: DataFrame, size: int) -> DataFrame:
    """(token, n, rank) over all documents; tokens that never occur follow in order of id, so that every id has a rank."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size, np.int64)
        for batch in batches:
            raw = batch.column("ids").cast(pa.large_binary())
            ends = np.frombuffer(raw.buffers()[1], np.int64)[raw.offset : raw.offset + len(raw) + 1]
            if ends[-1] > ends[0]:
                total += np.bincount(np.frombuffer(raw.buffers()[2], np.uint8)[ends[0] : ends[-1]].view("<u2"), minlength=size)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(total[at])], ["token", "n"])

    spark = tokens.sparkSession
    seen = tx.map_arrow(tokens.select("ids"), count, "token int, n long").groupBy("token").agg(F.sum("n").alias("n"))
    rows = {r.token: r.n for r in seen.collect()}  # at most the vocabulary
    n = np.zeros(size, np.int64)
    n[list(rows)] = list(rows.values())
    order = np.lexsort((np.arange(size), -n))
    table = pa.table({"token": pa.array(order.astype(np.int32)), "n": pa.array(n[order]), "rank": pa.array(np.arange(size, dtype=np.int32))})
    return spark.createDataFrame(table)


def pack(values: np.ndarray) -> tuple[bytes, bytes]:
    """Control and data bytes of non-negative integers below 2^32."""
    v = values.astype("<u4")
    more = (v > 0xFF).astype(np.uint8) + (v > 0xFFFF) + (v > 0xFFFFFF)
    quads = np.zeros((-(-len(v) // 4), 4), np.uint8)
    quads.ravel()[: len(v)] = more
    control = quads[:, 0] | quads[:, 1] << 2 | quads[:, 2] << 4 | quads[:, 3] << 6
    data = v.view(np.uint8).reshape(-1, 4)[np.arange(4) <= more[:, None]]
    return control.tobytes(), data.tobytes()


def unpack(control: bytes, data: bytes, n: int) -> np.ndarray:
    """The integers again: lengths by table lookup, then one gather."""
    size = _LENGTHS[np.frombuffer(control, np.uint8)].ravel()[:n]
    end = np.cumsum(size)
    raw = np.frombuffer(data + b"\0\0\0", np.uint8)
    steps = np.arange(4)
    parts = raw[(end - size)[:, None] + steps].astype(np.int64)
    parts[steps >= size[:, None]] = 0
    return parts @ (np.int64(1) << (8 * steps)).astype(np.int64)


def encode_binary(docs: DataFrame, vocabulary: str = VOCABULARY, keep_ids: bool = False) -> tuple[DataFrame, DataFrame]:
    """(doc_id, n_tokens, control, data[, ids]) of every document, and the rank table that decodes them."""
    size = tokenizer(vocabulary)[1]
    tokens = stored(token_table(docs, vocabulary), "token-ids")
    ranks = rank_table(tokens, size)
    lookup = np.zeros(size, np.uint32)
    for r in ranks.collect():  # the vocabulary
        lookup[r.token] = r.rank
    shared = docs.sparkSession.sparkContext.broadcast(lookup)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rank_of = shared.value
        for batch in batches:
            n, control, data = [], [], []
            for x in batch.column("ids"):
                if not x.is_valid:
                    n.append(None), control.append(None), data.append(None)
                    continue
                v = rank_of[np.frombuffer(x.as_buffer(), "<u2")]
                c, d = pack(v)
                n.append(len(v)), control.append(c), data.append(d)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(control, pa.binary()), pa.array(data, pa.binary()), *([batch.column("ids")] if keep_ids else [])],
                ["doc_id", "n_tokens", "control", "data", *(["ids"] if keep_ids else [])],
            )

    return tx.map_arrow(tokens, run, f"doc_id long, n_tokens long, control binary, data binary{', ids binary' if keep_ids else ''}"), ranks


def tokens_by_rank(ranks: DataFrame) -> np.ndarray:
    rows = ranks.collect()  # the vocabulary
    token_of = np.zeros(max((r["rank"] for r in rows), default=0) + 1, np.int32)
    for r in rows:
        token_of[r["rank"]] = r["token"]
    return token_of


def decode_binary(encoded: DataFrame, ranks: DataFrame) -> DataFrame:
    """(doc_id, token_ids) from the streams and the rank table."""
    token_of = tokens_by_rank(ranks)
    shared = encoded.sparkSession.sparkContext.broadcast(token_of)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        back = shared.value
        for batch in batches:
            cols = [batch.column(c).to_pylist() for c in ("n_tokens", "control", "data")]
            ids = [None if n is None else back[unpack(c, d, n)] for n, c, d in zip(*cols, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "token_ids"])

    return tx.map_arrow(encoded.select("doc_id", "n_tokens", "control", "data"), run, "doc_id long, token_ids array<int>")


def encode_checked(docs: DataFrame, vocabulary: str = VOCABULARY) -> DataFrame:
    """(doc_id, n_tokens, control, data, same, ranks): the streams of every document, decoded again and compared with its
    token ids (`same`, null for null text), and one more row, the only one with `ranks`: the token of each rank."""
    encoded, table = encode_binary(docs, vocabulary, keep_ids=True)
    token_of = tokens_by_rank(table)
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(token_of)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        back = shared.value
        for batch in batches:
            cols = [batch.column(c) for c in ("n_tokens", "control", "data", "ids")]
            same = []
            for n, c, d, x in zip(*cols, strict=True):
                got = back[unpack(c.as_py(), d.as_py(), n.as_py())] if x.is_valid else None
                same.append(None if got is None else bool(np.array_equal(got, np.frombuffer(x.as_buffer(), "<u2"))))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *cols[:3], pa.array(same, pa.bool_())], ["doc_id", "n_tokens", "control", "data", "same"])

    rows = tx.map_arrow(encoded, run, "doc_id long, n_tokens long, control binary, data binary, same boolean")
    last = spark.createDataFrame([(None, None, None, None, None, token_of.tolist())], "doc_id long, n_tokens long, control binary, data binary, same boolean, ranks array<int>")
    return rows.withColumn("ranks", F.lit(None).cast("array<int>")).unionByName(last)
