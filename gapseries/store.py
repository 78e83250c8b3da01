"""Stored corpora: flat episodes in a table bucketed by series, made once per session and source.

A trail groups by (probe, series), which the bucketing by series already satisfies: the exact scan
of a stored corpus has no exchange. Tables lie below the shared folder of the session and are
registered in its catalog by location only.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .runtime import fresh_path, path_exists

#: Bytes of a bucket that the number of buckets aims at.
BUCKET_BYTES = 256 << 20
#: (application, key) -> what was made for it.
_MADE: dict[tuple, object] = {}


def once(spark: SparkSession, key: tuple, make: Callable[[], object], path_of: Callable[[object], str]):
    """The value made for ``key`` in this application, made anew if its folder is gone."""
    full = (spark.sparkContext.applicationId, *key)
    if full not in _MADE or not path_exists(spark, path_of(_MADE[full])):
        _MADE[full] = make()
    return _MADE[full]


def buckets_for(spark: SparkSession, n_bytes: int | None = None) -> int:
    """Buckets of about ``BUCKET_BYTES``, one for each core at least."""
    return max(spark.sparkContext.defaultParallelism, -(-(n_bytes or 0) // BUCKET_BYTES))


def save(flat: DataFrame, name: str, n_bytes: int | None = None) -> tuple[str, str]:
    """Write a corpus; (table name, folder). ``n_bytes`` is an estimate of its size."""
    spark = flat.sparkSession
    path, table = fresh_path(spark, f"corpus-{name}"), f"gapseries_{name}_{uuid.uuid4().hex[:8]}"
    n = buckets_for(spark, n_bytes)
    # one task for each bucket, hence one file
    flat.repartition(n, "sid").write.bucketBy(n, "sid").sortBy("sid", "idx").option("path", path).saveAsTable(table)
    return table, path


def table(spark: SparkSession, name: str, uniform: int | None = None) -> DataFrame:
    """A saved corpus; ``uniform`` is the length that all its episodes have, if they have one."""
    rows = spark.table(name)
    return rows if uniform is None else rows.withColumn("len", F.col("len").alias("len", metadata={"uniform": uniform}))


def corpus(spark: SparkSession, key: tuple, make: Callable[[], DataFrame], name: str) -> DataFrame:
    """The stored corpus of ``key``, extracted and written at its first use."""
    from .operators.structure import uniform_length

    def build():
        flat = make()
        return (*save(flat, name), uniform_length(flat))

    made = once(spark, ("corpus", *key), build, lambda x: x[1])
    return table(spark, made[0], made[2])
