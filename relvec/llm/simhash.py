"""Near duplicates by SimHash and meet-in-the-middle ball hashing.

A document's signature is TABLES fingerprints of 32 bits: each bit is the sign of a sum, over its distinct words,
of +1 or -1 drawn by the hash of the word, times a weight that grows with the word's length up to four characters, since
shorter words are mostly function words. Two fingerprints within RADIUS = 2 bits meet: each emits every variant
within half the radius (itself and its 32 one-bit flips), and variants are shuffled. Any pair within the radius
shares a variant, so the search is exact for "some fingerprint within the radius". Colliding pairs are made
distinct and verified by the distance of their whole signatures, an estimate of the angle between the word sets.

Why several fingerprints: copies with a few percent of edited words differ in 6-12 % of bits, so one 64-bit
fingerprint would need a radius near 8 (10^9 variants); ten of 32 bits with radius 2 find 0.94 (Jaccard of word
triples 0.6) to 1.0 (0.8) of the pairs with 330 variants a document. Measured in README.

Identical word sets collapse before variants are emitted, so a hot document costs one ball, however often copied.

A document leaves only for one that stays and that it resembles: groups are the connected components of the verified pairs,
the least doc_id of each stays, and those within GROUP_DISTANCE of it go. What a chain of pairs holds beyond that distance
forms groups anew, until none is left.

Defined cases: a document without words (null, blank, punctuation) is never a duplicate; rows repeating a doc_id
are one document (they stay or go together); rows with a null doc_id take no part and stay; ties go to the least
doc_id; empty tables give empty results; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relvec.llm import textops as tx
from relvec.llm.components import link_components
from relvec.session import stored

TABLES, BITS, RADIUS = 10, 32, 2
#: Whole-signature distance (share of differing bits) up to which a colliding pair is a near duplicate:
#: copies with up to about 10 % edited words lie below, unrelated documents of one language above 0.38.
MAX_DISTANCE = 0.16
#: Two near duplicates of one document are at most this far apart, by the triangle inequality.
GROUP_DISTANCE = 2 * MAX_DISTANCE
#: Weights of words of 0, 1, 2, 3 and more characters.
WEIGHTS = np.array([0, 1, 1, 2, 8], np.int8)
ROW_BYTES, TASK_BYTES = 24, 64 << 20


def word_bits(distinct: pa.Array, tables: int) -> tuple[np.ndarray, np.ndarray]:
    """For the distinct words: a 64-bit hash (0 for no word), and the weighted signs as int8."""
    norm = tx.normal_form(distinct)
    length = np.asarray(pc.utf8_length(norm))
    h = np.where(length > 0, tx.word_hash(norm) | np.uint64(1), np.uint64(0))
    halves = -(-tables // 2)
    longs = np.stack([tx.mix(h + np.uint64(0x9E3779B97F4A7C15 * (i + 1) % 2**64)) for i in range(halves)], axis=1)
    bits = np.unpackbits(longs.view(np.uint8), axis=1)[:, : tables * BITS]
    return h, (bits.astype(np.int8) * 2 - 1) * WEIGHTS[np.minimum(length, 4)][:, None]


def signatures(texts: pa.Array, tables: int = TABLES) -> tuple[np.ndarray, np.ndarray]:
    """Signature bits [n, tables * 32] and a hash of each document's set of words (0 for none)."""
    offsets, codes, distinct = tx.words(texts)
    h, signs = word_bits(distinct, tables)
    # the same normal form written in several ways is one word
    order = np.argsort(h, kind="stable")
    fresh = np.append(True, h[order][1:] != h[order][:-1])
    ident = np.empty(len(h), np.int64)
    ident[order] = np.flatnonzero(fresh)[np.cumsum(fresh) - 1] if len(h) else []
    canon = order[ident] if len(h) else ident
    out = np.zeros((len(texts), tables * BITS), bool)
    whole = np.zeros(len(texts), np.uint64)
    for i in range(len(texts)):
        c = np.unique(canon[codes[offsets[i] : offsets[i + 1]]])
        c = c[h[c] > 0]
        if not len(c):
            continue
        out[i] = np.add.reduce(signs[c], axis=0, dtype=np.int32) > 0
        whole[i] = np.add.reduce(tx.mix(h[c])) | np.uint64(1)
    return out, whole


def signature_table(docs: DataFrame, tables: int = TABLES) -> DataFrame:
    """doc_id, the fingerprints as an array of int, and the word-set hash; documents without words drop out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tx.pieces(batch, "text", 1 << 20):
                bits, whole = signatures(tx.text_column(part, "text"), tables)
                prints = np.packbits(bits, axis=1).view(">i4").astype(np.int32)
                flat = pa.FixedSizeListArray.from_arrays(pa.array(prints.ravel()), tables).cast(pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id").cast(pa.int64()), flat, pa.array(whole.view(np.int64))], ["doc_id", "prints", "whole"]
                ).filter(pa.array(whole != 0))

    return tx.map_arrow(docs.select("doc_id", "text").where("doc_id is not null"), run, "doc_id long, prints array<int>, whole long")


def distance(a: str, b: str, tables: int = TABLES):
    """Share of differing bits of two signatures. Widened and masked: bit_count takes a negative int as 64 bits."""
    bits = F.aggregate(F.zip_with(a, b, lambda x, y: F.bit_count(x.bitwiseXOR(y).cast("long").bitwiseAND(F.lit(0xFFFFFFFF)))), F.lit(0), lambda s, x: s + x)
    return bits / float(tables * BITS)


def ball(prints: str):
    """All variants within half the radius of every fingerprint, as longs that also hold the table's number."""
    flips = F.array(F.lit(0), *[F.lit(int(np.int32(np.uint32(1 << i)))) for i in range(BITS)])

    def variants(x, i):
        place = F.shiftleft(i.cast("long"), 32)
        return F.transform(flips, lambda f: place + x.bitwiseXOR(f).cast("long") + F.lit(1 << 31))

    return F.flatten(F.transform(prints, variants))


def verified_pairs(sigs: DataFrame, max_distance: float = MAX_DISTANCE, tables: int = TABLES) -> DataFrame:
    """(a, b, distance) with a < b: pairs of representatives that collide in some variant and pass verification."""
    # a ball is some hundred times its signature: enough tasks that each sorts about TASK_BYTES of variants
    tasks = max(1, -(-sigs.count() * tables * (BITS + 1) * ROW_BYTES // TASK_BYTES))
    met = (
        sigs.repartition(tasks).select(F.explode(ball("prints")).alias("variant"), F.col("rep"))
        .groupBy("variant")
        .agg(F.collect_list("rep").alias("ids"))
        .where(F.size("ids") > 1)
        .select(F.explode(_pairs("ids")).alias("p"))
        .select("p.a", "p.b")
        .distinct()
    )
    left = sigs.select(F.col("rep").alias("a"), F.col("prints").alias("pa"))
    right = sigs.select(F.col("rep").alias("b"), F.col("prints").alias("pb"))
    return (
        met.join(left, "a").join(right, "b").select("a", "b", distance("pa", "pb", tables).alias("distance"))
        .where(F.col("distance") <= max_distance)
    )


def _pairs(ids: str):
    """Every pair of a bucket, the smaller id first; repeats inside a bucket can't occur (ids are distinct)."""
    s = F.sort_array(ids)
    each = F.transform(s, lambda x, i: F.transform(F.slice(s, i + 2, F.size(s)), lambda y: F.struct(x.alias("a"), y.alias("b"))))
    return F.flatten(each)


def _near(docs: DataFrame, max_distance: float, tables: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Signatures, (doc_id, rep) with the representative of each word set, and the verified pairs of representatives."""
    sigs = stored(signature_table(docs, tables), "simhash")
    reps = sigs.groupBy("whole").agg(F.min("doc_id").alias("rep"))
    of = sigs.select("doc_id", "whole").distinct().join(reps, "whole").select("doc_id", "rep")
    only = sigs.join(reps, "whole").where("doc_id = rep").dropDuplicates(["rep"]).select("rep", "prints")
    return sigs, of, stored(verified_pairs(only, max_distance, tables), "simhash-pairs")


def _star(sigs: DataFrame, of: DataFrame, pairs: DataFrame, tables: int, group_distance: float = GROUP_DISTANCE, groups: DataFrame | None = None) -> DataFrame:
    """groups: the components of the pairs, where they are known."""
    prints = sigs.dropDuplicates(["doc_id"]).select("doc_id", "prints")
    left, gone = pairs.select("a", "b"), None
    while True:
        groups = (link_components(left) if gone is not None or groups is None else groups).where("node <> component").withColumnsRenamed({"node": "rep", "component": "kept_doc_id"})
        theirs = prints.select(F.col("doc_id").alias("kept_doc_id"), F.col("prints").alias("pb"))
        met = groups.join(prints.select(F.col("doc_id").alias("rep"), F.col("prints").alias("pa")), "rep").join(theirs, "kept_doc_id")
        met = stored(met.select("rep", "kept_doc_id", distance("pa", "pb", tables).alias("distance")), "simhash-star")
        near, far = met.where(F.col("distance") <= group_distance), met.where(F.col("distance") > group_distance).select("rep")
        gone = near if gone is None else gone.unionByName(near)
        if far.isEmpty():
            break
        left = stored(left.join(far.withColumnRenamed("rep", "a"), "a", "left_semi").join(far.withColumnRenamed("rep", "b"), "b", "left_semi"), "simhash-left")
    # all documents of one word set have its representative's signature
    kept = of.join(gone, "rep", "left").select("doc_id", F.coalesce("kept_doc_id", "rep").alias("kept_doc_id"), F.coalesce("distance", F.lit(0.0)).alias("distance"))
    return kept.where("doc_id <> kept_doc_id")


def duplicate_edges(docs: DataFrame, max_distance: float = MAX_DISTANCE, tables: int = TABLES) -> DataFrame:
    """(doc_id, kept_doc_id, distance): every document that has a near duplicate which stays, the least doc_id of its
    group, and how far it is from that one: at most GROUP_DISTANCE."""
    return _star(*_near(docs, max_distance, tables), tables)


def duplicate_pairs(docs: DataFrame, max_distance: float = MAX_DISTANCE, tables: int = TABLES) -> DataFrame:
    """(kind, doc_id, kept_doc_id, distance, a, b, members). Rows of kind star are `duplicate_edges`; of kind pair the
    verified pairs a < b of representatives, all within max_distance; of kind members, once for each representative a of
    several documents, their doc_ids, which have one word set. The pairs of documents are those of the members."""
    sigs, of, pairs = _near(docs, max_distance, tables)
    none = lambda kind: F.lit(None).cast(kind)
    columns = ("kind", "doc_id", "kept_doc_id", "distance", "a", "b", "members")
    star = _star(sigs, of, pairs, tables).withColumns({"kind": F.lit("star"), "a": none("long"), "b": none("long"), "members": none("array<long>")})
    found = pairs.withColumns({"kind": F.lit("pair"), "doc_id": none("long"), "kept_doc_id": none("long"), "members": none("array<long>")})
    lists = of.groupBy(F.col("rep").alias("a")).agg(F.sort_array(F.collect_list("doc_id")).alias("members")).where(F.size("members") > 1)
    lists = lists.withColumns({"kind": F.lit("members"), "doc_id": none("long"), "kept_doc_id": none("long"), "distance": none("double"), "b": none("long")})
    return star.select(*columns).unionByName(found.select(*columns)).unionByName(lists.select(*columns))


def duplicate_classes(docs: DataFrame, max_distance: float = MAX_DISTANCE, tables: int = TABLES) -> DataFrame:
    """(doc_id, class_id, links, kept_doc_id, distance, duplicate), one row for each doc_id that is not null.

    class_id: the least doc_id among all that verified pairs and equal word sets connect. links: how many other documents
    are a verified pair with it or have its word set. kept_doc_id and distance: as in `duplicate_edges`, itself and 0 where it
    stays; duplicate: whether it leaves. Rows of one doc_id with several texts are one document: it joins the classes of
    its texts, and its links are those of all its texts."""
    sigs, of, pairs = _near(docs, max_distance, tables)
    of = stored(of.distinct(), "simhash-of")
    groups = stored(link_components(pairs), "simhash-groups")
    sizes = of.groupBy("rep").agg(F.count("*").alias("n"))
    ends = pairs.select(F.col("a").alias("rep"), F.col("b").alias("to")).unionByName(pairs.select(F.col("b").alias("rep"), F.col("a").alias("to")))
    # a copy counts for its representative, so that no pair of copies is written
    linked = ends.join(sizes.withColumnsRenamed({"rep": "to", "n": "m"}), "to").groupBy("rep").agg(F.sum("m").alias("m"))
    each = sizes.join(linked, "rep", "left").select("rep", (F.col("n") - 1 + F.coalesce("m", F.lit(0))).alias("links"))
    each = each.join(groups.withColumnRenamed("node", "rep"), "rep", "left").select("rep", "links", F.coalesce("component", "rep").alias("c"))
    mine = of.join(each, "rep").groupBy("doc_id").agg(F.sum("links").alias("links"), F.collect_set("c").alias("cs"))
    mine = stored(mine.select("doc_id", "links", F.array_min("cs").alias("c"), "cs"), "simhash-classes")
    across = mine.where(F.size("cs") > 1).select(F.col("c").alias("a"), F.explode("cs").alias("b"))
    if not across.isEmpty():
        mine = mine.join(link_components(across).withColumnRenamed("node", "c"), "c", "left").withColumn("c", F.coalesce("component", "c"))
    star = _star(sigs, of, pairs, tables, groups=groups).groupBy("doc_id").agg(F.min(F.struct("distance", "kept_doc_id")).alias("best"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id")).where("doc_id is not null").distinct()
    return rows.join(mine, "doc_id", "left").join(star, "doc_id", "left").select(
        "doc_id", F.coalesce("c", "doc_id").alias("class_id"), F.coalesce("links", F.lit(0)).cast("long").alias("links"),
        F.coalesce("best.kept_doc_id", "doc_id").alias("kept_doc_id"), F.coalesce("best.distance", F.lit(0.0)).alias("distance"), F.col("best").isNotNull().alias("duplicate"),
    )


def drop_near_duplicates(docs: DataFrame, max_distance: float = MAX_DISTANCE, tables: int = TABLES) -> DataFrame:
    """The documents without those that have a kept near duplicate."""
    gone = duplicate_edges(docs, max_distance, tables).select("doc_id").distinct()
    return docs.join(stored(gone, "simhash-gone"), "doc_id", "left_anti").select(*docs.columns)
