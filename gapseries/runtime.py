"""Session-level helpers: shared work folder, written intermediate tables, code shipping.

Intermediate tables that cut lineage are written as Parquet below the folder that the cluster
names in ``spark.checkpoint.dir``, so a lost executor costs a re-read, never a recomputation of
the whole job.
"""

from __future__ import annotations

import gc
import os
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession

_FALLBACK: dict[str, str] = {}
#: Rows of an Arrow batch of texts.
TEXT_ROWS = 1000


def work_dir(spark: SparkSession) -> str:
    """The shared folder of the session; a temporary one only on a local master that names none."""
    conf = spark.sparkContext.getConf()
    root = spark.conf.get("spark.checkpoint.dir", None) or conf.get("spark.checkpoint.dir", None)
    if root:
        return qualified(spark, root.rstrip("/"))
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    app = spark.sparkContext.applicationId
    if app not in _FALLBACK:
        _FALLBACK[app] = "file://" + tempfile.mkdtemp(prefix="gapseries-")
    return _FALLBACK[app]


def qualified(spark: SparkSession, path: str) -> str:
    """A path with its scheme, so that readers other than Spark find the same place."""
    if "://" in path:
        return path
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    full = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).makeQualified(p).toString()
    return "file://" + full[5:] if full.startswith("file:/") and not full.startswith("file://") else full


def path_exists(spark: SparkSession, path: str) -> bool:
    """Whether a file or folder is there."""
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(p)


def fresh_path(spark: SparkSession, name: str) -> str:
    """A new path for one table below the shared folder."""
    return f"{work_dir(spark)}/{name}-{uuid.uuid4().hex[:12]}"


def small_batches(spark: SparkSession) -> None:
    """Let Arrow batches of the session hold ``TEXT_ROWS`` rows at most: batches of whole texts lie in the memory of an executor and of its Python workers several times. Results do not depend on it."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(name))
    if now <= 0 or now > TEXT_ROWS:
        spark.conf.set(name, TEXT_ROWS)


def written(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage and plan depth."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    free_shuffles(spark)
    out._gapseries_path = path
    return out


def free_shuffles(spark: SparkSession) -> None:
    """Let Spark delete shuffle files that no live plan refers to; it does so when the driver collects garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def discard(*tables: DataFrame) -> None:
    """Delete tables made by :func:`written` that no later plan reads."""
    for t in tables:
        path = getattr(t, "_gapseries_path", None)
        if path:
            jvm = t.sparkSession._jvm
            p = jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(t.sparkSession._jsc.hadoopConfiguration()).delete(p, True)


def ship_code(spark: SparkSession) -> None:
    """Make this package importable in Python workers on executors that lack it (once per context)."""
    sc = spark.sparkContext
    if getattr(sc, "_gapseries_shipped", False):
        return
    root = os.path.dirname(os.path.abspath(__file__))
    target = os.path.join(tempfile.mkdtemp(prefix="gapseries-code-"), "gapseries_code.zip")
    with zipfile.ZipFile(target, "w") as z:
        for folder, _, names in os.walk(root):
            for n in names:
                if n.endswith(".py"):
                    full = os.path.join(folder, n)
                    z.write(full, os.path.join("gapseries", os.path.relpath(full, root)))
    sc.addPyFile(target)
    sc._gapseries_shipped = True
