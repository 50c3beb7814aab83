"""Session helpers: shared storage, lineage cuts and shipping the package to executors."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession

_SHIPPED: set[str] = set()


def get_session(app: str = "relvec", cores: int | str = "*", **conf: str) -> SparkSession:
    """A local session for tests and the bench; on a cluster the caller brings its own."""
    builder = (
        SparkSession.builder.master(f"local[{cores}]")
        .appName(app)
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "12g")
    )
    for key, value in conf.items():
        builder = builder.config(key, value)
    spark = builder.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def shared_dir(spark: SparkSession) -> str:
    """The folder that every executor can read: spark.checkpoint.dir. A fresh one on this machine where unset, for a
    session that runs in this process alone (tests); a cluster must name one."""
    sc = spark.sparkContext
    place = sc.getCheckpointDir()
    if place:
        return place
    place = spark.conf.get("spark.checkpoint.dir", None)
    if not place:
        if not re.fullmatch(r"local(\[[^\]]*\])?", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        place = tempfile.mkdtemp(prefix="relvec-")
    sc.setCheckpointDir(place)
    return sc.getCheckpointDir() or place


def cut_lineage(df: DataFrame) -> DataFrame:
    """Eager reliable checkpoint: later stages survive the loss of any executor."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame, name: str = "stage") -> DataFrame:
    """Write once as Parquet in the shared folder and read back; columnar, so it stays small."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}.parquet"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def ship(spark: SparkSession) -> None:
    """Give Python workers this package even where they don't start in the repository."""
    sc = spark.sparkContext
    if sc.applicationId in _SHIPPED:
        return
    root = os.path.dirname(os.path.abspath(__file__))
    if os.path.isdir(root):
        folder = tempfile.mkdtemp(prefix="relvec-ship-")  # read by the driver's file server only
        archive = os.path.join(folder, "relvec_ship.zip")
        with zipfile.ZipFile(archive, "w") as out:
            for base, _, names in os.walk(root):
                for name in names:
                    if name.endswith(".py"):
                        full = os.path.join(base, name)
                        out.write(full, os.path.join("relvec", os.path.relpath(full, root)))
        sc.addPyFile(archive)
    _SHIPPED.add(sc.applicationId)


def map_arrow(df: DataFrame, run, schema) -> DataFrame:
    """df.mapInArrow for functions of this package, which workers receive first."""
    ship(df.sparkSession)
    return df.mapInArrow(run, schema)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One given Parquet table."""
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
