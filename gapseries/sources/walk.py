"""Generated corpora: random walks from a template of starts, and series planted around a probe.

Also the Python data source ``gapseries_walk``, which makes the same walks on the executors.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.extract import numbered


def step_of(*key):
    """A step from -100 to 100 that depends on its key only, so that a retried task repeats it."""
    return F.pmod(F.xxhash64(*key), F.lit(201)) - 100


def random_walk(spark: SparkSession, n_series: int, car: int, m: int, seed: int = 7, rest: int = 2) -> DataFrame:
    """Flat corpus of ``n_series`` walks with ``car`` episodes of ``m`` slots; starts jitter around a common template."""
    rows = spark.range(n_series).select(F.col("id").alias("sid"), F.explode(F.sequence(F.lit(0), F.lit(car - 1))).alias("k"))
    jitter = F.pmod(F.xxhash64("sid", "k", F.lit(seed)), F.lit(max(1, m // 2)))
    steps = F.transform(F.sequence(F.lit(0), F.lit(m - 1)), lambda i: step_of(F.col("sid"), F.col("k"), i, F.lit(seed)))
    walk = F.transform(steps, lambda _, i: F.aggregate(F.slice(steps, 1, i + 1), F.lit(0).cast("bigint"), lambda s, x: s + x))
    return numbered(rows.select("sid", (F.col("k") * m * rest + jitter).alias("start"), F.lit(m).alias("len"), walk.alias("vals")))


def planted(flat: DataFrame, probe_id: int, down: tuple[int, int] = (4, 5), up: tuple[int, int] = (6, 5), most: int = 12) -> DataFrame:
    """Corpus in which sid % 5 = 0 converges to the probe and sid % 5 = 1 diverges from it, by integer powers of a ratio.

    The probe is one series, and it is joined by start: the broadcast side has its episodes only.
    """
    q = flat.where(F.col("sid") == probe_id).select("start", F.col("vals").alias("q"), F.least(F.col("idx") - 1, F.lit(most)).alias("k"))
    joined = flat.join(F.broadcast(q), "start", "left")
    power = lambda a, b: lambda d: F.signum(d).cast("bigint") * F.floor(F.abs(d) * F.pow(F.lit(a), F.col("k")) / F.pow(F.lit(b), F.col("k"))).cast("bigint")

    def moved(f):
        return F.zip_with("vals", "q", lambda v, x: F.when(x.isNull() | v.isNull(), v).otherwise(x + f(v - x)))

    vals = F.when(F.col("q").isNull() | (F.col("sid") == probe_id), F.col("vals")).when(F.col("sid") % 5 == 0, moved(power(*down))).when(F.col("sid") % 5 == 1, moved(power(*up))).otherwise(F.col("vals"))
    return joined.withColumn("vals", vals).select(*flat.columns)


class WalkSource(DataSource):
    """Options: n_series, car, m, seed, partitions."""

    @classmethod
    def name(cls) -> str:
        return "gapseries_walk"

    def schema(self) -> str:
        return "sid bigint, idx int, start bigint, len int, vals array<bigint>"

    def reader(self, schema) -> WalkReader:
        return WalkReader({k.lower(): v for k, v in self.options.items()})


class WalkReader(DataSourceReader):
    """One partition for each run of series."""

    def __init__(self, options: dict):
        get = lambda k, d: int(options.get(k, d))
        self.n, self.car, self.m, self.seed, self.parts = get("n_series", 100), get("car", 15), get("m", 16), get("seed", 7), get("partitions", 8)

    def partitions(self):
        return [InputPartition((self.n * i // self.parts, self.n * (i + 1) // self.parts)) for i in range(self.parts)]

    def read(self, partition):
        import random

        for sid in range(*partition.value):
            r = random.Random(sid * 1_000_003 + self.seed)
            for k in range(self.car):
                level, vals = 0, []
                for _ in range(self.m):
                    level += r.randrange(-100, 101)
                    vals.append(level)
                yield sid, k + 1, k * self.m * 2 + r.randrange(max(1, self.m // 2)), self.m, vals


def register(spark: SparkSession) -> None:
    """Make ``spark.read.format('gapseries_walk')`` known to a session."""
    from ..runtime import ship_code

    ship_code(spark)
    spark.dataSource.register(WalkSource)
