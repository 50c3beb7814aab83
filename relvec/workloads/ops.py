"""One small query for each surrounding operator, each with its SQL."""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf

from relvec.functions import distance, times
from relvec.operators import baselines, measure, relational, search
from relvec.session import shared_dir, table
from relvec.sources import vecfiles, vectors
from relvec.workloads import sqltext as S

_REG: dict = {}
_SQL: dict[str, str] = {}


def op(sql: str | None = None):
    def wrap(f):
        _REG[f"op_{f.__name__}"] = f
        if sql:
            _SQL[f"op_{f.__name__}"] = sql
        return f

    return wrap


def _path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"


EMB = "SELECT vec_id AS id, label, round(list_sum(embedding::DOUBLE[]), 6) AS total FROM embeddings"


def _facts(df: DataFrame) -> DataFrame:
    return df.select("id", "label", F.round(F.aggregate(distance.doubles("vec"), F.lit(0.0), lambda s, x: s + x), 6).alias("total"))


@op(EMB)
def scan_parquet(spark: SparkSession, sf: str) -> DataFrame:
    return _facts(vectors.emb(spark, sf))


@op(EMB)
def scan_orc(spark: SparkSession, sf: str) -> DataFrame:
    p = _path(spark, "orc")
    vectors.emb(spark, sf).write.orc(p)
    return _facts(spark.read.orc(p))


@op(EMB)
def scan_json(spark: SparkSession, sf: str) -> DataFrame:
    p = _path(spark, "json")
    vectors.emb(spark, sf).write.json(p)
    return _facts(spark.read.schema("id long, vec array<float>, label int").json(p))


@op(EMB)
def scan_csv(spark: SparkSession, sf: str) -> DataFrame:
    """Vectors as JSON text in a CSV column."""
    p = _path(spark, "csv")
    vectors.emb(spark, sf).withColumn("vec", F.to_json("vec")).write.option("header", True).csv(p)
    raw = spark.read.option("header", True).schema("id long, vec string, label int").csv(p)
    return _facts(raw.withColumn("vec", F.from_json("vec", "array<float>")))


@op(EMB)
def scan_text(spark: SparkSession, sf: str) -> DataFrame:
    p = _path(spark, "text")
    vectors.emb(spark, sf).select(F.concat_ws("\t", F.col("id").cast("string"), F.col("label").cast("string"), F.to_json("vec")).alias("value")).write.text(p)
    f = F.split("value", "\t")
    return _facts(spark.read.text(p).select(f[0].cast("long").alias("id"), f[1].cast("int").alias("label"), F.from_json(f[2], "array<float>").alias("vec")))


@op("SELECT row_number() OVER (ORDER BY vec_id) - 1 AS id, round(list_sum(embedding::DOUBLE[]), 6) AS total FROM embeddings")
def scan_fvecs(spark: SparkSession, sf: str) -> DataFrame:
    """Written as fvecs and read by the data source in small ranges."""
    p = _path(spark, "fvecs").removeprefix("file:")
    vecfiles.write(vectors.emb(spark, sf), p)
    return _facts(vecfiles.read(spark, p, records=100).withColumn("label", F.lit(0))).drop("label")


@op("SELECT vec_id AS id, label, round(list_sum(embedding::DOUBLE[]), 6) AS total FROM embeddings")
def packed_binary_vectors(spark: SparkSession, sf: str) -> DataFrame:
    """Vectors as little-endian bytes, back to arrays."""
    @arrow_udf("binary")
    def pack(col: pa.Array) -> pa.Array:
        return pa.array([np.asarray(v.as_py(), "<f4").tobytes() for v in col], pa.binary())

    e = vectors.emb(spark, sf)
    return _facts(vectors.as_vectors(e.select("id", pack("vec").alias("vec"), "label"), "id", "vec", ("label",)))


@op("SELECT label, count(*) AS n FROM embeddings GROUP BY label")
def sink_partitioned(spark: SparkSession, sf: str) -> DataFrame:
    p = _path(spark, "parts")
    vectors.emb(spark, sf).write.partitionBy("label").parquet(p)
    return spark.read.parquet(p).groupBy("label").agg(F.count("*").alias("n")).select(F.col("label").cast("int").alias("label"), "n")


@op("SELECT vec_id AS id, round(sqrt(list_inner_product(embedding::DOUBLE[], embedding::DOUBLE[])), 6) AS norm, round(list_sum(embedding[1:8]::DOUBLE[]), 6) AS head FROM embeddings")
def project_vectors(spark: SparkSession, sf: str) -> DataFrame:
    return vectors.emb(spark, sf).select("id", F.round(distance.norm("vec"), 6).alias("norm"), F.round(F.aggregate(F.slice(distance.doubles("vec"), 1, 8), F.lit(0.0), lambda s, x: s + x), 6).alias("head"))


@op("SELECT p_partkey, p_name FROM part WHERE p_retailprice < 950 AND p_size <= 25 AND p_size BETWEEN 3 AND 30 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#23') AND p_type LIKE '%E%' AND p_name IS NOT NULL")
def filter_predicates(spark: SparkSession, sf: str) -> DataFrame:
    p = table(spark, sf, "part")
    c = F.col
    return p.where((c("p_retailprice") < 950) & (c("p_size") <= 25) & c("p_size").between(3, 30) & c("p_brand").isin("Brand#11", "Brand#12", "Brand#23") & c("p_type").like("%E%") & ~c("p_name").eqNullSafe(None)).select("p_partkey", "p_name")


@op("SELECT doc_id, lang FROM documents d WHERE EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND l.quality = 1)")
def filter_exists(spark: SparkSession, sf: str) -> DataFrame:
    for t in ("documents", "labels"):
        table(spark, sf, t).createOrReplaceTempView(f"ops_{t}")
    return spark.sql("SELECT doc_id, lang FROM ops_documents d WHERE EXISTS (SELECT 1 FROM ops_labels l WHERE l.doc_id = d.doc_id AND l.quality = 1)")


_JOIN = "SELECT vec_id, label, p_brand, p_size FROM embeddings JOIN part ON vec_id = p_partkey"


def _join(hint: str):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        part = table(spark, sf, "part").select(F.col("p_partkey").alias("vec_id"), "p_brand", "p_size").hint(hint)
        return table(spark, sf, "embeddings").select("vec_id", "label").join(part, "vec_id")

    return run


for _name, _hint in (("hash", "shuffle_hash"), ("merge", "merge"), ("broadcast", "broadcast")):
    _REG[f"op_join_{_name}"], _SQL[f"op_join_{_name}"] = _join(_hint), _JOIN


@op("SELECT d.doc_id, d.source, l.quality, l.toxic FROM documents d FULL OUTER JOIN (SELECT * FROM labels WHERE toxic = 0) l ON d.doc_id = l.doc_id")
def join_outer(spark: SparkSession, sf: str) -> DataFrame:
    d, l = table(spark, sf, "documents").select("doc_id", "source"), table(spark, sf, "labels").where("toxic = 0").withColumnRenamed("doc_id", "l_id")
    return d.join(l, d.doc_id == l.l_id, "full_outer").select("doc_id", "source", "quality", "toxic")


@op("SELECT vec_id FROM embeddings WHERE vec_id IN (SELECT doc_id FROM labels WHERE toxic = 0)")
def join_semi(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "embeddings").select("vec_id").join(table(spark, sf, "labels").where("toxic = 0").select(F.col("doc_id").alias("vec_id")), "vec_id", "left_semi")


@op("SELECT vec_id FROM embeddings WHERE vec_id NOT IN (SELECT doc_id FROM labels WHERE toxic = 1)")
def join_anti(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "embeddings").select("vec_id").join(table(spark, sf, "labels").where("toxic = 1").select(F.col("doc_id").alias("vec_id")), "vec_id", "left_anti")


@op(f"WITH {S.E}, {S.Q}, {S.everything('w')} SELECT qid, count(*) AS n, min(dist) AS nearest FROM w WHERE dist < 1.2 GROUP BY qid")
def join_theta(spark: SparkSession, sf: str) -> DataFrame:
    q, e = vectors.emb_queries(spark, sf), vectors.emb(spark, sf)
    return baselines.count_within(q, e, 1.2)


_BANDS = "(SELECT s AS band, 900.0 + 7 * s AS low, 900.0 + 7 * s + 10 AS high FROM range(12) t(s))"


@op(f"SELECT band, count(*) AS n, round(sum(p_retailprice), 4) AS total FROM part JOIN {_BANDS} b ON p_retailprice BETWEEN low AND high GROUP BY band")
def join_band(spark: SparkSession, sf: str) -> DataFrame:
    bands = spark.range(12).select(F.col("id").alias("band"), (F.lit(900.0) + 7 * F.col("id")).alias("low"), (F.lit(910.0) + 7 * F.col("id")).alias("high"))
    got = relational.band_join(table(spark, sf, "part"), bands, "p_retailprice", "low", "high", 5.0)
    return got.groupBy("band").agg(F.count("*").alias("n"), F.round(F.sum("p_retailprice"), 4).alias("total"))


@op("""SELECT a.event_id, b.last_value FROM (SELECT * FROM events WHERE event_type = (SELECT min(event_type) FROM events)) a LEFT JOIN LATERAL
(SELECT value AS last_value FROM events e WHERE e.user_id = a.user_id AND e.event_type = (SELECT max(event_type) FROM events) AND e.ts <= a.ts ORDER BY e.ts DESC, e.event_id DESC LIMIT 1) b ON TRUE""")
def join_asof(spark: SparkSession, sf: str) -> DataFrame:
    e = table(spark, sf, "events")
    ends = e.agg(F.min("event_type").alias("lo"), F.max("event_type").alias("hi"))
    x = e.crossJoin(F.broadcast(ends))
    left = x.where("event_type = lo").select("event_id", "user_id", "ts")
    right = x.where("event_type = hi").select(F.col("event_id").alias("r_id"), "user_id", "ts", F.col("value").alias("last_value"))
    return relational.asof_join(left, right, ["user_id"], "ts", ["last_value"], tie="r_id").select("event_id", "last_value")


@op("""SELECT a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id
AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000""")
def join_interval(spark: SparkSession, sf: str) -> DataFrame:
    e = table(spark, sf, "events")
    a = e.select(F.col("event_id").alias("left_id"), "user_id", F.col("ts").alias("lts"))
    b = e.select(F.col("event_id").alias("right_id"), "user_id", F.col("ts").alias("rts"))
    return relational.interval_join(a, b, "user_id", "lts", "rts", 600).where("left_id < right_id").select("left_id", "right_id")


@op("""SELECT label, count(*) AS n, count(DISTINCT vec_id % 7) AS kinds, round(stddev_samp(embedding[1]::DOUBLE), 6) AS spread, round(corr(embedding[1]::DOUBLE, embedding[2]::DOUBLE), 6) AS r,
max_by(vec_id, embedding[1]) AS top, count(*) FILTER (WHERE vec_id % 2 = 0) AS even FROM embeddings GROUP BY label""")
def aggregate_stats(spark: SparkSession, sf: str) -> DataFrame:
    e = vectors.emb(spark, sf).withColumn("a", F.col("vec")[0].cast("double")).withColumn("b", F.col("vec")[1].cast("double"))
    return e.groupBy("label").agg(
        F.count("*").alias("n"), F.count_distinct(F.col("id") % 7).alias("kinds"), F.round(F.stddev_samp("a"), 6).alias("spread"), F.round(F.corr("a", "b"), 6).alias("r"),
        F.max_by("id", "a").alias("top"), F.count_if(F.col("id") % 2 == 0).alias("even"),
    )


@op("SELECT lang, source, count(*) AS n, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY ROLLUP (lang, source)")
def aggregate_rollup(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents").rollup("lang", "source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@op("SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)")
def aggregate_cube(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents").cube("lang", "source").agg(F.count("*").alias("n"))


@op("SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def aggregate_grouping_sets(spark: SparkSession, sf: str) -> DataFrame:
    return relational.grouping_sets(table(spark, sf, "documents"), [["lang"], ["source"], []], [F.count("*").alias("n")])


@op("SELECT source, count(*) AS n FROM documents GROUP BY source HAVING count(*) > (SELECT count(*) FROM documents) / 30.0")
def aggregate_having(spark: SparkSession, sf: str) -> DataFrame:
    d = table(spark, sf, "documents")
    total = d.agg((F.count("*") / 30.0).alias("t"))
    return d.groupBy("source").agg(F.count("*").alias("n")).crossJoin(F.broadcast(total)).where("n > t").drop("t")


@op("SELECT source, count(*) FILTER (WHERE lang = 'de') AS de, count(*) FILTER (WHERE lang = 'en') AS en, count(*) FILTER (WHERE lang = 'es') AS es, count(*) FILTER (WHERE lang = 'fr') AS fr FROM documents GROUP BY source")
def pivot(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents").groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).count().na.fill(0)


@op("SELECT doc_id, 'quality' AS name, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")
def unpivot(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "labels").unpivot("doc_id", ["quality", "toxic"], "name", "value")


@op(f"WITH {S.E}, v AS (SELECT label, unnest(vec) AS x, generate_subscripts(vec, 1) - 1 AS pos FROM e) SELECT label, pos::INTEGER AS pos, round(avg(x), 6) AS m, count(*) AS n FROM v GROUP BY ALL")
def vector_mean(spark: SparkSession, sf: str) -> DataFrame:
    m = relational.vector_mean(vectors.emb(spark, sf), "label", "vec")
    return m.select("label", F.posexplode("mean").alias("pos", "m"), "n").select("label", "pos", F.round("m", 6).alias("m"), "n")


_WIN = "OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey)"


@op(f"""SELECT p_partkey, row_number() {_WIN}::INTEGER AS rn, rank() OVER (PARTITION BY p_brand ORDER BY p_size)::INTEGER AS rk, dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size)::INTEGER AS dr,
ntile(4) {_WIN}::INTEGER AS quarter, round(percent_rank() OVER (PARTITION BY p_brand ORDER BY p_size), 6) AS pr, round(cume_dist() OVER (PARTITION BY p_brand ORDER BY p_size), 6) AS cd FROM part""")
def window_ranks(spark: SparkSession, sf: str) -> DataFrame:
    w, s = Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey"), Window.partitionBy("p_brand").orderBy("p_size")
    return table(spark, sf, "part").select(
        "p_partkey", F.row_number().over(w).alias("rn"), F.rank().over(s).alias("rk"), F.dense_rank().over(s).alias("dr"), F.ntile(4).over(w).alias("quarter"),
        F.round(F.percent_rank().over(s), 6).alias("pr"), F.round(F.cume_dist().over(s), 6).alias("cd"),
    )


@op("""SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after, first_value(value) OVER w AS first_v, round(avg(value) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS moving,
count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS hour_n FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)""")
def window_frames(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    hour = Window.partitionBy("user_id").orderBy(times.micros("ts")).rangeBetween(-3_600_000_000, 0)
    return table(spark, sf, "events").select(
        "event_id", F.lag("value").over(w).alias("before"), F.lead("value").over(w).alias("after"), F.first("value").over(w).alias("first_v"),
        F.round(F.avg("value").over(w.rowsBetween(-2, 0)), 6).alias("moving"), F.count("*").over(hour).alias("hour_n"),
    )


@op("SELECT p_brand, p_partkey, rank FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey)::INTEGER AS rank FROM part) WHERE rank <= 3")
def topk_per_group(spark: SparkSession, sf: str) -> DataFrame:
    return relational.topk_per_group(table(spark, sf, "part"), ["p_brand"], [F.col("p_retailprice").desc(), F.col("p_partkey")], 3).select("p_brand", "p_partkey", "rank")


@op("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20 OFFSET 5")
def sort_limit_offset(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "part").select("p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey").offset(5).limit(20)


_SETS = "SELECT vec_id % 50 AS x FROM embeddings WHERE label < 5"
_SETS2 = "SELECT vec_id % 70 AS x FROM embeddings WHERE label >= 5"


@op(f"SELECT 'union' AS kind, count(*) AS n, sum(x)::BIGINT AS s FROM ({_SETS} UNION ALL {_SETS2}) UNION ALL SELECT 'intersect', count(*), sum(x)::BIGINT FROM ({_SETS} INTERSECT ALL {_SETS2}) UNION ALL SELECT 'except', count(*), sum(x)::BIGINT FROM ({_SETS} EXCEPT ALL {_SETS2})")
def set_operations(spark: SparkSession, sf: str) -> DataFrame:
    e = vectors.emb(spark, sf)
    a, b = e.where("label < 5").select((F.col("id") % 50).alias("x")), e.where("label >= 5").select((F.col("id") % 70).alias("x"))
    out = None
    for kind, d in (("union", a.unionByName(b)), ("intersect", a.intersectAll(b)), ("except", a.exceptAll(b))):
        r = d.agg(F.count("*").alias("n"), F.sum("x").alias("s")).select(F.lit(kind).alias("kind"), "n", "s")
        out = r if out is None else out.unionByName(r)
    return out


_H = "('0x' || substr(md5('0:' || doc_id), 1, 8))::BIGINT"


@op(f"SELECT doc_id, lang FROM documents WHERE {_H} % 1000000 < 250000")
def sample_by_hash(spark: SparkSession, sf: str) -> DataFrame:
    return relational.hash_sample(table(spark, sf, "documents"), "doc_id", 250_000).select("doc_id", "lang")


@op()
def sample_stratified(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents").sampleBy("lang", {"de": 0.5, "fr": 0.25}, seed=7).groupBy("lang").agg(F.count("*").alias("n"))


@op("""SELECT item_id, lower(trim(text))[1:20] AS head, length(text) AS n, md5(text) AS digest, array_length(string_split(text, ' '))::INTEGER AS words, regexp_replace(text, '[^a-zA-Z]', '', 'g')[1:10] AS letters,
levenshtein(regexp_replace(text, '[^a-zA-Z]', '', 'g')[1:10], regexp_replace(text, '[^a-zA-Z]', '', 'g')[2:11])::INTEGER AS edits, concat(item_id, ':', text[1:1]) AS tag FROM benchmark""")
def string_functions(spark: SparkSession, sf: str) -> DataFrame:
    t = F.col("text")
    letters = F.regexp_replace(t, "[^a-zA-Z]", "")
    return table(spark, sf, "benchmark").select(
        "item_id", F.substring(F.lower(F.trim(t)), 1, 20).alias("head"), F.length(t).cast("long").alias("n"), F.md5(t).alias("digest"), F.size(F.split(t, " ")).alias("words"),
        F.substring(letters, 1, 10).alias("letters"), F.levenshtein(F.substring(letters, 1, 10), F.substring(letters, 2, 10)).alias("edits"),
        F.concat(F.col("item_id").cast("string"), F.lit(":"), F.substring(t, 1, 1)).alias("tag"),
    )


@op("""SELECT o_orderkey, year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, epoch(date_trunc('month', o_orderdate))::BIGINT AS month_s, date_diff('day', TIMESTAMP '1995-01-01', date_trunc('day', o_orderdate))::INTEGER AS days,
epoch(o_orderdate + INTERVAL 30 DAY)::BIGINT AS due FROM orders""")
def date_functions(spark: SparkSession, sf: str) -> DataFrame:
    d = F.col("o_orderdate")
    return table(spark, sf, "orders").select(
        "o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), times.seconds(F.date_trunc("month", times.instant(d)).cast("timestamp_ntz")).alias("month_s"), F.datediff(d, F.to_date(F.lit("1995-01-01"))).alias("days"),
        times.seconds(d + F.expr("INTERVAL 30 DAYS")).alias("due"),
    )


@op("SELECT p_partkey, round(sqrt(p_retailprice), 6) AS root, round(pow(p_size, 1.5), 6) AS p, round(ln(p_retailprice), 6) AS l, round(exp(p_size / 50.0), 6) AS x, abs(p_size - 25) AS a, floor(p_retailprice)::BIGINT AS f, ceil(p_retailprice)::BIGINT AS c, bit_count(p_partkey)::INTEGER AS bits, (p_partkey & 7) AS low, xor(p_partkey, 5) AS x5 FROM part")
def math_functions(spark: SparkSession, sf: str) -> DataFrame:
    price, size, key = F.col("p_retailprice"), F.col("p_size"), F.col("p_partkey")
    return table(spark, sf, "part").select(
        "p_partkey", F.round(F.sqrt(price), 6).alias("root"), F.round(F.pow(size, F.lit(1.5)), 6).alias("p"), F.round(F.log(price), 6).alias("l"), F.round(F.exp(size / 50.0), 6).alias("x"), F.abs(size - 25).alias("a"),
        F.floor(price).alias("f"), F.ceil(price).alias("c"), F.bit_count(key).alias("bits"), key.bitwiseAND(F.lit(7).cast("long")).alias("low"), key.bitwiseXOR(F.lit(5).cast("long")).alias("x5"),
    )


@op("""SELECT vec_id, round(list_sum([x * 2 FOR x IN embedding::DOUBLE[]]), 6) AS doubled, len([x FOR x IN embedding IF x > 0])::INTEGER AS positive, round(list_sort(embedding::DOUBLE[])[1], 6) AS least, len(list_distinct([round(x, 1) FOR x IN embedding::DOUBLE[]]))::INTEGER AS kinds,
list_position(embedding, list_max(embedding))::BIGINT AS at FROM embeddings""")
def array_functions(spark: SparkSession, sf: str) -> DataFrame:
    v = distance.doubles("vec")
    return vectors.emb(spark, sf).select(
        F.col("id").alias("vec_id"), F.round(F.aggregate(F.transform(v, lambda x: x * 2), F.lit(0.0), lambda s, x: s + x), 6).alias("doubled"), F.size(F.filter(v, lambda x: x > 0)).alias("positive"),
        F.round(F.sort_array(v)[0], 6).alias("least"), F.size(F.array_distinct(F.transform(v, lambda x: F.round(x, 1)))).alias("kinds"), F.array_position("vec", F.array_max("vec")).alias("at"),
    )


@op("SELECT item_id, w, count(*) AS n FROM (SELECT item_id, unnest(string_split(lower(text), ' ')) AS w FROM benchmark) GROUP BY ALL HAVING count(*) > 1")
def map_functions(spark: SparkSession, sf: str) -> DataFrame:
    """Word counts as a map, then its entries."""
    words = F.split(F.lower("text"), " ")
    counts = F.map_from_arrays(F.array_distinct(words), F.transform(F.array_distinct(words), lambda w: F.size(F.filter(words, lambda x: x == w)).cast("long")))
    return table(spark, sf, "benchmark").select("item_id", F.explode(F.map_filter(counts, lambda k, v: v > 1)).alias("w", "n"))


@op("SELECT event_id, (props->>'$.k')::BIGINT AS k, (props->>'$.k')::BIGINT % 2 = 0 AS even FROM events")
def json_functions(spark: SparkSession, sf: str) -> DataFrame:
    j = F.from_json("props", "struct<k:long>")
    via_path = F.get_json_object("props", "$.k").cast("long")
    return table(spark, sf, "events").select("event_id", j.k.alias("k"), (via_path % 2 == 0).alias("even"))


@op("SELECT event_id, (props->>'$.k')::BIGINT AS k FROM events")
def variant_values(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "long").alias("k"))


@op(f"WITH {S.E}, {S.Q}, {S.everything('w')}, {S.ranked('w', 3, 'r')} SELECT qid, id, rank FROM r")
def struct_candidates(spark: SparkSession, sf: str) -> DataFrame:
    """Candidates as an array of structs, opened again."""
    top = baselines.brute_force(vectors.emb_queries(spark, sf), vectors.emb(spark, sf), 3)
    packed = top.groupBy("qid").agg(F.sort_array(F.collect_list(F.struct("rank", "id"))).alias("c"))
    return packed.select("qid", F.inline("c")).select("qid", "id", "rank")


@op(f"WITH {S.E}, {S.Q}, {S.everything('w')}, {S.ranked('w', 10, 'a')}, {S.ranked('w', 5, 'b')} SELECT qid, count(*) AS common FROM a JOIN b USING (qid, id) GROUP BY qid")
def result_intersection(spark: SparkSession, sf: str) -> DataFrame:
    e, q = vectors.emb(spark, sf), vectors.emb_queries(spark, sf)
    a, b = baselines.brute_force(q, e, 10).select("qid", "id"), baselines.brute_force(q, e, 5).select("qid", "id")
    return a.intersect(b).groupBy("qid").agg(F.count("*").alias("common"))


@op(f"WITH {S.E}, {S.Q}, {S.everything('w', selfless=True)}, {S.ranked('w', 5, 'r')} SELECT least(qid, id) AS a, greatest(qid, id) AS b, round(min(dist), 6) AS dist FROM r GROUP BY ALL")
def self_pairs(spark: SparkSession, sf: str) -> DataFrame:
    found = baselines.brute_force(vectors.emb_queries(spark, sf), vectors.emb(spark, sf), 6)
    top = search.merge_topk(found.where("qid <> id"), 5)
    return search.self_join(top).select("a", "b", F.round("dist", 6).alias("dist"))


@op("SELECT edge, value::DOUBLE AS value FROM (VALUES ('low', 0.97832), ('high', 0.98768)) t(edge, value)")
def confidence_interval(spark: SparkSession, sf: str) -> DataFrame:
    low, high = measure.binomial_ci(0.983, 2931)
    return spark.createDataFrame([("low", round(low, 6)), ("high", round(high, 6))], "edge string, value double")


def queries() -> dict:
    return dict(_REG)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)
