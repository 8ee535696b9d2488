"""What the engine needs from a Spark session that somebody else has started."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Tables above this many bytes are never broadcast by a hint of ours.
BROADCAST_BYTES = 8 << 20


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share; a folder of this machine only where the session names none, as in tests."""
    found = spark.sparkContext._jsc.sc().getCheckpointDir()
    if found.isEmpty():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not re.match(r"local($|\[)", spark.sparkContext.master):
            raise ValueError("on a cluster spark.checkpoint.dir must name a folder that all executors share")
        spark.sparkContext.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoints-"))
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
    return found.get()


def shared_path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, name: str) -> tuple[DataFrame, int]:
    """Writes df to the shared folder and reads it again, with its number of rows from the same job."""
    from pyspark.sql import Observation

    seen, path = Observation(), shared_path(df.sparkSession, name)
    df.observe(seen, F.count(F.lit(1)).alias("rows")).write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), seen.get["rows"]


def dropped(df: DataFrame) -> None:
    """Deletes the files of a table that `stored` wrote; other plans are left alone."""
    spark, folder = df.sparkSession, shared_folder(df.sparkSession)
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs
    for path in {f.rpartition("/")[0] for f in df.inputFiles()}:
        if path.split(":", 1)[-1].lstrip("/").startswith(folder.split(":", 1)[-1].lstrip("/")):
            p = hadoop.Path(path)
            p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def materialized(df: DataFrame, name: str, mode: str = "parquet") -> tuple[DataFrame, int]:
    """Rows kept for later joins, and how many: as files (survive lost executors, compressed), a checkpoint (likewise,
    not compressed) or persisted (fastest; lost parts are computed again)."""
    if mode == "parquet":
        return stored(df, name)
    if mode == "checkpoint":
        shared_folder(df.sparkSession)
        df = df.checkpoint()
    elif mode == "persist":
        df = df.persist()
    else:
        raise ValueError(mode)
    return df, df.count()


def small(df: DataFrame, rows: int, width: int = 32) -> DataFrame:
    """df with a broadcast hint if its size, rows times width, is within BROADCAST_BYTES."""
    return F.broadcast(df) if rows * width <= BROADCAST_BYTES else df


_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Sends this package to the executors once a session, so that their Python finds it wherever they run."""
    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    _shipped.add(app)
    root = os.path.dirname(os.path.abspath(__file__))
    path = os.path.join(tempfile.mkdtemp(prefix="package-"), "tuplescout.zip")
    with zipfile.ZipFile(path, "w") as z:
        for folder, _, names in os.walk(root):
            for n in names:
                if n.endswith(".py"):
                    full = os.path.join(folder, n)
                    z.write(full, os.path.relpath(full, os.path.dirname(root)))
    spark.sparkContext.addPyFile(path)
