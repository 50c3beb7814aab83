"""The same steps through Spark's other Python interfaces, to compare with the Arrow functions that the engine uses."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relvec.functions import arrays
from relvec.operators import localindex, route, search
from relvec.operators.codebook import Codebook
from relvec.session import ship


def assign_pandas(df: DataFrame, book: Codebook, vec_col: str = "vec") -> DataFrame:
    """route.assign by a scalar pandas function: each vector becomes an object of its own on the way."""
    ship(df.sparkSession)
    router = route.Router(book, "exact", df.sparkSession)

    def nearest(vecs):
        import pandas as pd

        return pd.Series(router(np.stack(vecs.to_numpy()).astype(np.float64), 1)[0][:, 0].astype(np.int32)) if len(vecs) else pd.Series([], dtype="int32")

    return df.select("*", F.coalesce(F.pandas_udf(nearest, "int", F.PandasUDFType.SCALAR)(vec_col), F.lit(-1)).alias("cell_id"))


def cogrouped_search(assigned: DataFrame, expanded: DataFrame, book: Codebook, k: int, index_type: str = "FLAT", params: dict | None = None) -> DataFrame:
    """Build and probe in one cogrouped map by cell: no payload leaves the worker, but a cell is held whole, unsegmented."""
    ship(assigned.sparkSession)
    options, metric = dict(params or {}), book.metric

    def run(docs: pa.Table, asked: pa.Table) -> pa.Table:
        names = ["qid", "id", "dist"]
        if not docs.num_rows or not asked.num_rows:
            return pa.table([pa.array([], pa.int64()), pa.array([], pa.int64()), pa.array([], pa.float64())], names)
        payload = localindex.fit(index_type, np.asarray(docs.column("id")), arrays.matrix(docs.column("vec")), metric)
        hit, d, _ = localindex.search(payload, arrays.matrix(asked.column("qvec"), np.float64), k, **options)
        rows, cols = np.nonzero(hit >= 0)
        return pa.table([pa.array(np.asarray(asked.column("qid"))[rows]), pa.array(hit[rows, cols]), pa.array(d[rows, cols])], names)

    docs = assigned.select("cell_id", "id", F.col("vec").cast("array<float>").alias("vec"))
    asked = expanded.select("cell_id", "qid", F.col("qvec").cast("array<float>").alias("qvec"))
    hits = docs.groupBy("cell_id").cogroup(asked.groupBy("cell_id")).applyInArrow(run, "qid long, id long, dist double")
    return search.merge_topk(hits, k)


def register_table_function(spark: SparkSession, book: Codebook, nprobe: int, name: str = "nearest_cells") -> None:
    """A SQL table function of a vector: FROM queries, LATERAL nearest_cells(qvec) gives (probe_rank, cell_id, cell_dist), a row
    for each of the nprobe nearest cells. It is called row by row; route_cells in its array form is not."""
    ship(spark)
    router = route.Router(book, "exact", spark)

    class NearestCells:
        def eval(self, vec):
            if vec is not None:
                cells, d = router(np.array([vec], np.float64), nprobe)
                for r, (c, x) in enumerate(zip(cells[0].tolist(), d[0].tolist(), strict=True)):
                    yield r + 1, c, x

    spark.udtf.register(name, F.udtf(NearestCells, returnType="probe_rank int, cell_id int, cell_dist double"))
