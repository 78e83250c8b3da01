"""Stored two-layer index: leaves by start slot, coded episodes inside them, a manifest of what counts.

Layout below one folder of the shared file system:

* ``data/batch=B/leaf=L``: coded episodes, each file sorted by start;
* ``series/batch=B``: episodes that the batch adds to each series;
* ``manifest/N.json``: bounds, codebook and committed batches of version N.

A writer first writes its batch and then publishes the next manifest under a name that must be
new, so a lost executor or driver leaves files that no manifest names, and of two writers one fails.
Splitting a leaf writes its rows under two new leaf numbers; the old number leaves the manifest.
"""

from __future__ import annotations

import json
import uuid
from dataclasses import asdict, dataclass, replace

import pyarrow as pa
from pyspark.sql import DataFrame, Row, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import codes as cd
from ..operators import features as ft
from ..operators import structure as st
from ..settings import DEFAULT
from . import routing
from . import strategies as sg


@dataclass(frozen=True)
class Index:
    """One version of an index. ``lows`` are the bounds between leaves, ``ids`` the leaf numbers in their order."""

    path: str
    version: int
    m: int
    sv: int
    window: int
    book: list
    error: float
    lows: list
    ids: list
    next_id: int
    batches: list
    added: list
    files: int = 1
    uniform: int | None = None

    @property
    def n_windows(self) -> int:
        """Words of one histogram."""
        return max(1, self.m // self.sv - self.window + 1)


def _fs(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), p, jvm.org.apache.hadoop.fs.Path


def publish(spark: SparkSession, index: Index) -> Index:
    """Write the manifest of a version that must not exist yet."""
    target = f"{index.path}/manifest/{index.version:08d}.json"
    fs, to, path = _fs(spark, target)
    if fs.exists(to):
        raise RuntimeError(f"version {index.version} exists: another writer was first")
    body = {k: v for k, v in asdict(index).items() if k != "path"}
    draft = path(f"{index.path}/manifest/_{uuid.uuid4().hex}")
    out = fs.create(draft, False)
    out.write(bytearray(json.dumps(body).encode()))
    out.close()
    if not fs.rename(draft, to):
        raise RuntimeError(f"version {index.version} could not be published")
    return index


def opened(spark: SparkSession, path: str, version: int | None = None) -> Index:
    """The newest version of an index, or a given one."""
    if version is None:
        fs, p, _ = _fs(spark, f"{path}/manifest")
        version = max(int(n[:-5]) for n in (s.getPath().getName() for s in fs.listStatus(p)) if n.endswith(".json"))
    text = spark.read.text(f"{path}/manifest/{version:08d}.json", wholetext=True).first()[0]
    return Index(path=path, **json.loads(text))


def _numbered_leaf(index: Index):
    return F.get(F.array(*(F.lit(i) for i in index.ids)), sg.leaf_of(F.col("start"), index.lows)).alias("leaf")


def _store(rows: DataFrame, index: Index) -> str:
    """Write coded episodes with their leaves as one batch; a large leaf goes through several tasks."""
    batch = uuid.uuid4().hex[:12]
    spread = rows.repartition("leaf", F.pmod(F.xxhash64("sid"), F.lit(index.files)))
    spread.sortWithinPartitions("leaf", "start").write.partitionBy("leaf").parquet(f"{index.path}/data/batch={batch}")
    return batch


def _add(flat: DataFrame, index: Index) -> Index:
    """Code the episodes with the frozen codebook, route them by the frozen bounds, write both tables."""
    coded = cd.coded(flat, index.sv, index.window, index.book)
    batch = _store(coded.select("*", _numbered_leaf(index)), index)
    same = st.uniform_length(flat) if st.uniform_length(flat) == index.m and (index.uniform or not index.batches) else None
    flat.groupBy("sid").agg(F.count(F.lit(1)).alias("n")).write.parquet(f"{index.path}/series/batch={batch}")
    return replace(index, batches=[*index.batches, batch], added=[*index.added, batch], uniform=same)


def build(flat: DataFrame, path: str, m: int, sv: int, window: int, leaves: int = DEFAULT.leaves, share: float = DEFAULT.sample_share, codebook: int = DEFAULT.codebook, method: str = "frequent", files: int = 1) -> Index:
    """Bounds and codebook from a sample of whole series, then every episode coded and stored."""
    spark = flat.sparkSession
    some = sg.sampled(flat, share)
    lows = sorted(set(sg.leaf_bounds(some, leaves)))
    hist = cd.histograms(some, sv, window)
    book = (ft.kmeans_codebook if method == "kmeans" else cd.frequent_codebook)(hist, codebook)
    if not book:
        book = [[0] * DEFAULT.alphabet**DEFAULT.segments]
    error = cd.coding_error(hist, book).first()[0] or 0.0
    index = Index(path, 1, m, sv, window, book, float(error), lows, list(range(len(lows) + 1)), len(lows) + 1, [], [], files)
    return publish(spark, _add(flat, index))


def append(spark: SparkSession, index: Index, flat: DataFrame) -> Index:
    """Add episodes of new or known series; codebook and bounds stay as they are."""
    return publish(spark, replace(_add(flat, index), version=index.version + 1))


def drift(index: Index, flat: DataFrame) -> DataFrame:
    """(error, base, ratio): coding error of new episodes against that of the sample the codebook comes from."""
    rows = cd.coding_error(cd.histograms(flat, index.sv, index.window), index.book)
    base = F.lit(index.error)
    return rows.select("error", base.alias("base"), F.when(base > 0, F.col("error") / base).alias("ratio"))


def schema_of(index: Index) -> str:
    """Columns of the stored rows; known beforehand, so a read needs no look into the files."""
    parts = "".join(f", code_{p} int, level_{p} bigint, spread_{p} bigint" for p in range(index.sv))
    return f"sid bigint, car int, idx int, start bigint, len int{parts}, batch string, leaf int"


def rows(spark: SparkSession, index: Index, leaves: list[int] | None = None) -> DataFrame:
    """Coded episodes of the committed batches, in the living leaves or some of them: other folders are not read."""
    data = spark.read.schema(schema_of(index)).option("basePath", f"{index.path}/data").parquet(*(f"{index.path}/data/batch={b}" for b in index.batches))
    if index.uniform is not None:
        data = data.withColumn("len", F.col("len").alias("len", metadata={"uniform": index.uniform}))
    return data.where(F.col("leaf").isin(index.ids if leaves is None else leaves))


def cardinalities(spark: SparkSession, index: Index) -> DataFrame:
    """(sid, car) over all batches."""
    parts = spark.read.option("basePath", f"{index.path}/series").parquet(*(f"{index.path}/series/batch={b}" for b in index.added))
    return parts.groupBy("sid").agg(F.sum("n").cast("int").alias("car"))


def stats(spark: SparkSession, index: Index) -> DataFrame:
    """(leaf, n, files, bytes) of every leaf that holds rows."""
    each = rows(spark, index).select("leaf", F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_size").alias("size"))
    files = each.groupBy("leaf", "file").agg(F.max("size").alias("size"), F.count(F.lit(1)).alias("n"))
    return files.groupBy("leaf").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("files"), F.sum("size").alias("bytes"))


def overfull(spark: SparkSession, index: Index, skew: float = 4.0) -> list[int]:
    """Leaves with more than ``skew`` times the mean number of rows."""
    counts = {r["leaf"]: r["count"] for r in rows(spark, index).groupBy("leaf").count().collect()}
    mean = sum(counts.values()) / max(1, len(index.ids))
    return sorted(leaf for leaf, n in counts.items() if n > skew * mean)


def split(spark: SparkSession, index: Index, leaf: int) -> Index:
    """Cut a leaf at its median start; one whose episodes all start together stays."""
    old = rows(spark, index, [leaf])
    low, cut = old.agg(F.min("start"), F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY start)")).first()
    if low is None:
        return index
    if cut == low:
        cut = old.where(F.col("start") > low).agg(F.min("start")).first()[0]
        if cut is None:
            return index
    at, left, right = index.ids.index(leaf), index.next_id, index.next_id + 1
    moved = old.drop("batch").withColumn("leaf", F.when(F.col("start") < cut, left).otherwise(right))
    batch = _store(moved, index)
    lows = [*index.lows[:at], int(cut), *index.lows[at:]]
    ids = [*index.ids[:at], left, right, *index.ids[at + 1 :]]
    return publish(spark, replace(index, version=index.version + 1, lows=lows, ids=ids, next_id=right + 1, batches=[*index.batches, batch]))


def balanced(spark: SparkSession, index: Index, skew: float = 4.0) -> Index:
    """Split until no leaf that can be cut is overfull."""
    whole: set[int] = set()
    while todo := [x for x in overfull(spark, index, skew) if x not in whole]:
        after = split(spark, index, todo[0])
        if after is index:
            whole.add(todo[0])
        index = after
    return index


def coded_probes(spark: SparkSession, index: Index, some: list[Row]) -> DataFrame:
    """Probe episodes with the table rows of their pieces; as large as the batch, so it is broadcast."""
    lut, level, spread = cd.tables([r["q_vals"] for r in some], index.sv, index.window, index.book)
    data = {c: pa.array([r[c] for r in some], t) for c, t in (("probe_id", pa.int64()), ("q_car", pa.int32()), ("q_idx", pa.int32()), ("q_start", pa.int64()), ("q_len", pa.int32()))}
    words = len(index.book)
    for p in range(index.sv):
        data[f"lut_{p}"] = pa.ListArray.from_arrays(pa.array(range(0, words * len(some) + 1, words), pa.int32()), pa.array(lut[:, p].ravel()))
        data[f"q_level_{p}"], data[f"q_spread_{p}"] = pa.array(level[:, p]), pa.array(spread[:, p])
    return spark.createDataFrame(pa.table(data))


def candidates(spark: SparkSession, index: Index, chosen: routing.Selection, overlap_min: float = DEFAULT.overlap_min, structure_min: float = 0.0) -> DataFrame:
    """Trail points by feature distance, with their leaf, of every overlapping episode in the chosen leaves."""
    q = coded_probes(spark, index, chosen.rows)
    flat = rows(spark, index, [index.ids[i] for i in chosen.leaves]).drop("batch")
    pairs = st.overlap_pairs(q, flat, overlap_min, index.m, structure_min=structure_min if len(index.added) == 1 else 0.0).withColumn("dkey", cd.distance(index.sv, index.n_windows))
    narrow = pairs.select("probe_id", "sid", "q_idx", "idx", "q_start", "q_len", "q_car", "car", "start", "ov", "leaf", "dkey")
    single = index.uniform is not None and overlap_min >= 0.5 and all(r["q_len"] == index.uniform for r in chosen.rows)
    points = (narrow if single else st.resolve(narrow)).select("probe_id", "sid", "q_idx", "q_start", "q_len", "q_car", "car", "leaf", "dkey")
    if len(index.added) > 1:
        points = points.drop("car").join(cardinalities(spark, index), "sid")
    return points


def selection(index: Index, probes: DataFrame | list[Row], overlap_min: float = DEFAULT.overlap_min, side: str = "none", keep: float = 1.0, skip: float = 0.0) -> routing.Selection:
    """Episodes and leaves that a batch needs from this index."""
    return routing.select(probes if isinstance(probes, list) else routing.collected(probes), index.lows, overlap_min, index.m, side, keep, skip)


def rebuilt(spark: SparkSession, index: Index, flat: DataFrame, most: float = 2.0, share: float = DEFAULT.sample_share) -> Index:
    """A new index of the whole corpus beside the old one if the coding error has grown by more than ``most`` times."""
    ratio = drift(index, sg.sampled(flat, share)).first()["ratio"]
    if ratio is not None and ratio <= most:
        return index
    return build(flat, f"{index.path}-{uuid.uuid4().hex[:8]}", index.m, index.sv, index.window, max(1, len(index.ids)), share, files=index.files)


def lookup(spark: SparkSession, index: Index, probes: DataFrame, policy: str = "all", k: int = 10, overlap_min: float = DEFAULT.overlap_min) -> DataFrame:
    """Trail points by feature distance: every overlapping episode, or the ``k`` nearest of each leaf (``local_topk``)."""
    if policy not in ("all", "local_topk"):
        raise ValueError(f"unknown policy {policy!r}")
    points = candidates(spark, index, selection(index, probes, overlap_min), overlap_min)
    if policy == "local_topk":
        near = Window.partitionBy("probe_id", "q_idx", "leaf").orderBy("dkey", "sid")
        points = points.withColumn("_r", F.row_number().over(near)).where(F.col("_r") <= k).drop("_r")
    return points


def with_structure(spark: SparkSession, found: DataFrame, chosen: routing.Selection) -> DataFrame:
    """Where some probe episodes are left out, structure is the matched share of those that took part."""
    if chosen.whole:
        return found
    taken = spark.createDataFrame(list(chosen.taken.items()) or [(None, None)], "probe_id bigint, q_taken int")
    return found.join(F.broadcast(taken), "probe_id").withColumn("structure", F.col("n") / F.col("q_taken")).drop("q_taken")


def converging(spark: SparkSession, index: Index, probes: DataFrame | list[Row], gap_variance: str = "as_ties", structure_min: float = DEFAULT.structure_min, side: str = "none", keep: float = 1.0, skip: float = 0.0, within: tuple[int, int] | None = None, min_points: int = DEFAULT.min_points) -> DataFrame:
    """Trend statistics of all candidates by feature distance; test them at the approximate level.

    One scan for the whole batch. ``side`` and ``keep`` load the leaves of some probe episodes only,
    ``skip`` leaves out the leaves of least worth, ``within`` those outside a window of time; where
    episodes are left out, structure is the matched share of those that took part.
    """
    if within is not None:
        probes = [r for r in (probes if isinstance(probes, list) else routing.collected(probes)) if within[0] <= r["q_start"] <= within[1]]
    chosen = selection(index, probes, DEFAULT.overlap_min, side, keep, skip)
    whole = chosen.whole and within is None
    found = sg.trails(candidates(spark, index, chosen, structure_min=structure_min if whole else 0.0).drop("leaf"), index.m)
    found = with_structure(spark, found, chosen if whole else replace(chosen, whole=False))
    return sg.tested(sg.filtered(found, structure_min, min_points), gap_variance)
