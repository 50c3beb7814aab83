"""fvecs, ivecs and bvecs files as a Spark data source, and a writer.

Each record is a little-endian int32 dimension, then so many float32, int32 or uint8. Records have one size, so a file is cut
into partitions of whole records and every task reads its own range.
"""

from __future__ import annotations

import glob
import os

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

_KINDS = {"fvecs": ("<f4", 4), "ivecs": ("<i4", 4), "bvecs": ("u1", 1)}
RECORDS = 65_536


class _Range(InputPartition):
    def __init__(self, path: str, start: int, count: int, first_id: int, dim: int):
        self.path, self.start, self.count, self.first_id, self.dim = path, start, count, first_id, dim


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.kind = options.get("kind", "fvecs")
        self.files = sorted(glob.glob(options["path"])) if not os.path.isdir(options["path"]) else sorted(glob.glob(os.path.join(options["path"], f"*.{self.kind}")))
        self.records = int(options.get("records", RECORDS))

    def partitions(self):
        out, base = [], 0
        for f in self.files:
            size = os.path.getsize(f)
            if not size:
                continue
            with open(f, "rb") as h:
                dim = int(np.frombuffer(h.read(4), "<i4")[0])
            n = size // (4 + dim * _KINDS[self.kind][1])
            out += [_Range(f, s, min(self.records, n - s), base + s, dim) for s in range(0, n, self.records)]
            base += n
        return out or [_Range("", 0, 0, 0, 0)]

    def read(self, p):
        if not p.count:
            return
        dtype, width = _KINDS[self.kind]
        size = 4 + p.dim * width
        with open(p.path, "rb") as h:
            h.seek(p.start * size)
            raw = np.frombuffer(h.read(p.count * size), "u1").reshape(p.count, size)
        x = np.ascontiguousarray(raw[:, 4:]).view(dtype).astype(np.float32)
        offs = pa.array(np.arange(0, p.count * p.dim + 1, p.dim, dtype=np.int32))
        vec = pa.ListArray.from_arrays(offs, pa.array(x.ravel()))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(p.first_id, p.first_id + p.count)), vec], ["id", "vec"])


class VecFiles(DataSource):
    """spark.read.format("vecfiles").option("kind", "fvecs").load(path)"""

    @classmethod
    def name(cls) -> str:
        return "vecfiles"

    def schema(self) -> str:
        return "id long, vec array<float>"

    def reader(self, schema: StructType) -> DataSourceReader:
        return _Reader(dict(self.options))


def read(spark: SparkSession, path: str, kind: str = "fvecs", records: int = RECORDS) -> DataFrame:
    """(id, vec); ids number the records over the files in name order."""
    if kind not in _KINDS:
        raise ValueError(f"kind {kind!r} is none of {sorted(_KINDS)}")
    spark.dataSource.register(VecFiles)
    return spark.read.format("vecfiles").option("kind", kind).option("records", str(records)).load(path)


def write(df: DataFrame, folder: str, kind: str = "fvecs", files: int = 1) -> None:
    """One file a partition, in order of id, in a folder that all executors share."""
    dtype, _ = _KINDS[kind]
    os.makedirs(folder, exist_ok=True)

    def run(batches):
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        n, name = 0, os.path.join(folder, f"part-{part:05d}.{kind}")
        with open(name + ".tmp", "wb") as h:
            for b in batches:
                for v in b.column("vec"):
                    x = np.asarray(v.as_py(), dtype)
                    h.write(np.array([len(x)], "<i4").tobytes() + x.tobytes())
                    n += 1
        os.replace(name + ".tmp", name)  # a retried task writes the same file again
        yield pa.RecordBatch.from_arrays([pa.array([n])], ["n"])

    ordered = df.select("id", "vec").repartitionByRange(files, "id").sortWithinPartitions("id")
    ordered.mapInArrow(run, "n long").agg(F.sum("n")).collect()
