"""WARC transaction assembly: one nested row for each capture.

Records of a capture name each other through concurrent-to identifiers, in any direction and over any number of
steps (metadata may name the request, which names the response). Records are linked by the least rank (response,
request, metadata, other; then a 16-byte digest of the record id) reachable over these links. Linking runs on digests
alone; payloads move to their record's digest, where repeats are dropped, and to their capture. A capture is named by its
record of least (rank, record id). Between these two exchanges payloads lie compressed.

Input columns: record_id, record_type, concurrent_to (array of ids), target_uri, record_date, headers (map), payload
(binary). Output: capture_id, target_uri, capture_date, n_records, and arrays response, request, metadata and other of
the records' structs in order of (date, id).

Defined cases: a record with a null id can't be named; it forms a capture of its own keyed by a null id only if it
names a known record, else it is left out; links to unknown ids are ignored; rows repeating a record id count once
(the least by date and payload); a capture without a response is keyed by its least request, and so on; null types go to
other; empty tables give empty results; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf

from relvec.session import ship, stored

TYPES = ("response", "request", "metadata")
FIELDS = ("record_id", "record_type", "concurrent_to", "target_uri", "record_date", "headers", "payload")


def records_of_pages(pages: DataFrame) -> DataFrame:
    """Request, response and metadata records of crawled pages (page_id, url, html), as a crawler would have written them.

    Ids derive from the page id. Requests name the response; metadata names the response for even pages and the request
    for odd ones; every third response names its request as well."""
    rid = lambda kind: F.concat(F.lit("urn:uuid:"), F.md5(F.concat_ws(":", F.lit(kind), F.col("page_id").cast("string"))))
    date = F.timestamp_seconds(F.lit(1_700_000_000) + F.col("page_id"))
    host = F.regexp_extract("url", r"^https?://([^/?#]+)", 1)
    path = F.regexp_extract("url", r"^https?://[^/?#]+(/[^#]*)?", 1)
    get = F.concat(F.lit("GET "), path, F.lit(" HTTP/1.1\r\nHost: "), host, F.lit("\r\n\r\n"))
    base = pages.select("page_id", "url", "html").where("page_id is not null")
    third, odd = F.col("page_id") % 3 == 0, F.pmod("page_id", F.lit(2)) == 1
    none = F.array().cast("array<string>")

    def record(kind, links, headers, payload):
        return F.struct(
            rid(kind).alias("record_id"), F.lit(kind).alias("record_type"), links.alias("concurrent_to"), F.col("url").alias("target_uri"),
            date.alias("record_date"), headers.alias("headers"), payload.cast("binary").alias("payload"),
        )

    html_len = F.octet_length(F.coalesce("html", F.lit(""))).cast("string")
    response = record("response", F.when(third, F.array(rid("request"))).otherwise(none), F.create_map(F.lit("Content-Type"), F.lit("text/html"), F.lit("Content-Length"), html_len), F.col("html"))
    request = record("request", F.array(rid("response")), F.create_map(F.lit("Host"), host), get)
    metadata = record("metadata", F.when(odd, F.array(rid("request"))).otherwise(F.array(rid("response"))), F.create_map(F.lit("Content-Type"), F.lit("application/warc-fields")),
                      F.concat(F.lit("fetchTimeMs: "), (F.col("page_id") % 1000).cast("string"), F.lit("\r\n")))
    return base.select(F.explode(F.array(response, request, metadata)).alias("r")).select("r.*")


def _rank(kind: str = "record_type"):
    out = F.lit(len(TYPES))
    for i, t in reversed(list(enumerate(TYPES))):
        out = F.when(F.col(kind) == t, F.lit(i)).otherwise(out)
    return out


def _pack(raw: bytes) -> bytes:
    """A payload for the exchanges: a zero byte and itself, or a one, its length and a zstd frame if that is shorter."""
    small = pa.Codec("zstd").compress(raw, asbytes=True) if len(raw) > 64 else raw
    return b"\1" + len(raw).to_bytes(8, "little") + small if len(small) + 8 < len(raw) else b"\0" + raw


def _unpack(packed: bytes) -> bytes:
    return pa.Codec("zstd").decompress(packed[9:], int.from_bytes(packed[1:9], "little"), asbytes=True) if packed[0] else packed[1:]


@arrow_udf(T.BinaryType())
def packed_payload(column: Iterator[pa.Array]) -> Iterator[pa.Array]:
    for a in column:
        yield pa.array([None if x is None else _pack(x) for x in a.to_pylist()], pa.binary())


@arrow_udf(T.ArrayType(T.BinaryType()))
def raw_payloads(column: Iterator[pa.Array]) -> Iterator[pa.Array]:
    for a in column:
        yield pa.array([None if row is None else [None if x is None else _unpack(x) for x in row] for row in a.to_pylist()], pa.list_(pa.binary()))


def _digest(column):
    """16 bytes in the place of an id of any length."""
    return F.unhex(F.md5(column))


def capture_keys(records: DataFrame) -> DataFrame:
    """(h, c): the digest of each record id and that of its capture, found on digests alone: the least (rank, digest) is
    passed along links until nothing changes."""
    ids = records.where("record_id is not null").select(_digest("record_id").alias("h"), _rank().cast("byte").alias("r"))
    now = stored(ids.groupBy("h").agg(F.min("r").alias("r")).select("h", F.struct("r", F.col("h").alias("i")).alias("best")), "warc-ids")
    links = records.where("record_id is not null").select("record_id", F.explode("concurrent_to").alias("to")).where("to is not null and record_id <> to")
    links = links.select(_digest("record_id").alias("a"), _digest("to").alias("b"))
    known = links.join(now.select(F.col("h").alias("b")), "b", "left_semi")
    edges = stored(known.select("a", "b").unionByName(known.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "warc-links")
    while True:
        heard = edges.join(now.select(F.col("h").alias("b"), "best"), "b").groupBy("a").agg(F.min("best").alias("heard"))
        step = now.join(heard.withColumnRenamed("a", "h"), "h", "left").select("h", F.least("best", "heard").alias("best"), (F.col("heard") < F.col("best")).alias("moved"))
        step = stored(step, "warc-step")
        now = step.drop("moved")
        if step.where("moved").limit(1).count() == 0:
            return now.select("h", F.col("best.i").alias("c"))


def assemble(records: DataFrame) -> DataFrame:
    """One nested row for each capture."""
    ship(records.sparkSession)
    rows = records.select(*FIELDS)
    keys = capture_keys(rows)
    # the order of repeats is that of whole payloads; what moves is the packed form
    rows = rows.select(*FIELDS[:-1], F.xxhash64("payload").alias("mark"), packed_payload("payload").alias("payload"))
    entry = F.struct("record_date", "record_id", "record_type", "target_uri", "headers", "payload", "concurrent_to")
    whole = F.struct(*[F.col(c) for c in FIELDS])
    light = F.struct("record_date", "mark")
    once = rows.where("record_id is not null").groupBy(_digest("record_id").alias("h")).agg(F.min_by(whole, light).alias("x"))
    own = once.join(keys.hint("merge"), "h").select("c", "x.*")
    nameless = rows.where("record_id is null").withColumn("to", F.explode("concurrent_to"))
    adopted = nameless.withColumn("h", _digest("to")).join(keys, "h").select("c", *FIELDS)
    linked = own.unionByName(adopted).select("c", _rank().alias("kind"), entry.alias("e"))
    lists = [F.sort_array(F.collect_list(F.when(F.col("kind") == i, F.struct(F.col("e.record_date"), F.col("e.record_id"), F.col("e.target_uri"), F.col("e.concurrent_to"), F.map_entries("e.headers").alias("h"), F.col("e.payload"))))).alias(t)
             for i, t in enumerate([*TYPES, "other"])]
    named = F.when(F.col("e.record_id").isNotNull(), F.struct("kind", F.col("e.record_id").alias("i")))
    kinds = [*TYPES, "other"]
    got = linked.groupBy("c").agg(F.min(named).alias("first"), F.count("*").alias("n_records"), *lists).withColumn("capture_id", F.col("first.i"))

    got = got.withColumns({f"raw_{t}": raw_payloads(F.transform(t, lambda s: s.payload)) for t in kinds})

    def plain(name: str):
        return F.transform(
            name,
            lambda s, i: F.struct(s.record_id.alias("record_id"), s.record_date.alias("record_date"), s.target_uri.alias("target_uri"), s.concurrent_to.alias("concurrent_to"),
                                  F.map_from_entries(s.h).alias("headers"), F.get(f"raw_{name}", i).alias("payload")),
        ).alias(name)

    lead = F.coalesce(*[F.get(t, F.lit(0)) for t in kinds])
    return got.select("capture_id", lead.target_uri.alias("target_uri"), lead.record_date.alias("capture_date"), "n_records", *[plain(t) for t in kinds])


def summary(captures: DataFrame) -> DataFrame:
    """Flat facts of each capture."""
    body = F.get("response", F.lit(0)).payload
    return captures.select(
        "capture_id", "target_uri", F.unix_seconds("capture_date").alias("capture_second"), "n_records", F.size("request").alias("n_requests"), F.size("metadata").alias("n_metadata"),
        F.octet_length(body).alias("payload_bytes"), F.md5(body).alias("payload_md5"),
    )
