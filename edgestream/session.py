"""Session helpers: the shared folder of the cluster and small table readers."""

from __future__ import annotations

import os
import tempfile
import threading
import uuid
import zipfile

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


_SHIPPING = threading.Lock()


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors see, without a trailing slash.

    It is what ``spark.checkpoint.dir`` names. Only where that is unset (tests,
    a laptop) a temporary folder is made and set as the checkpoint folder.
    """
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not named and not sc.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors see")
    if not named:
        named = "file://" + tempfile.mkdtemp(prefix="edgestream-")
        sc.setCheckpointDir(named)
    elif not sc.getCheckpointDir():
        sc.setCheckpointDir(named)
    return named.rstrip("/")


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path below the shared folder."""
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def ship(spark: SparkSession) -> None:
    """Give the Python workers this package, once for each application, wherever it lies on the driver."""
    sc = spark.sparkContext
    with _SHIPPING:
        _ship(sc)


def _ship(sc) -> None:
    if getattr(sc, "_edgestream_shipped", False):
        return
    root = os.path.dirname(os.path.abspath(__file__))
    base = os.path.join(tempfile.mkdtemp(prefix="edgestream-"), "edgestream")
    with zipfile.ZipFile(base + ".zip", "w") as z:
        for folder, _, names in os.walk(root):
            for name in names:
                if name.endswith(".py"):
                    full = os.path.join(folder, name)
                    z.write(full, os.path.relpath(full, os.path.dirname(root)))
    sc.addPyFile(base + ".zip")
    sc._edgestream_shipped = True


def drop_path(spark: SparkSession, path: str) -> None:
    """Delete a folder that ``scratch`` named (no error if it is gone)."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def save(df: DataFrame, name: str, **options: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends there."""
    spark = df.sparkSession
    path = scratch(spark, name)
    df.write.options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def counted(df: DataFrame, name: str) -> tuple[DataFrame, int]:
    """As ``save``, and the number of rows, observed while they are written."""
    seen = Observation()
    out = save(df.observe(seen, F.count(F.lit(1)).alias("n")), name)
    return out, int(seen.get["n"])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables."""
    return spark.read.parquet(os.path.join(sf_dir, f"{name}.parquet"))
