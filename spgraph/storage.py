"""Tables that cut lineage: Parquet in the folder all executors share.

Loops and multi-pass operators call :func:`materialize` where a lazily re-run
plan would repeat work.  A written table survives the loss of any executor and
is computed once, unlike ``checkpoint()``, which runs its last stage twice.
"""

from __future__ import annotations

import atexit
import os
import tempfile
import uuid
import weakref

from pyspark.sql import DataFrame, SparkSession

_WRITTEN: dict[str, weakref.ref] = {}


def shared_dir(spark: SparkSession) -> str:
    """The cluster's ``spark.checkpoint.dir``; a local folder only where it is unset."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        master = spark.sparkContext.master
        if not master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        found = "file://" + os.path.join(tempfile.gettempdir(), "spgraph-shared")
    return found.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    """A fresh folder name under the shared folder, removed when the program ends."""
    path = f"{shared_dir(spark)}/spgraph-{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex[:12]}"
    _WRITTEN[path] = weakref.ref(spark)
    return path


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder of :func:`new_path` through Spark's own file system layer."""
    hadoop = spark._jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark._jsc.hadoopConfiguration()).delete(hadoop, True)
    _WRITTEN.pop(path, None)


def materialize(df: DataFrame, name: str = "table") -> DataFrame:
    """Write ``df`` to the shared folder and return a scan of what was written."""
    path = new_path(df.sparkSession, name)
    df.write.mode("overwrite").option("compression", "zstd").parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._spgraph_path = path
    return out


def drop(df: DataFrame | None) -> None:
    """Delete the table behind a frame returned by :func:`materialize`, once nothing reads it."""
    path = getattr(df, "_spgraph_path", None)
    if path:
        remove(df.sparkSession, path)


@atexit.register
def _clean() -> None:
    for path, ref in list(_WRITTEN.items()):
        spark = ref()
        try:
            if spark is not None and spark.sparkContext._jsc is not None:
                remove(spark, path)
        except Exception:  # the JVM has ended already; the folder is the cluster's scratch space
            return
