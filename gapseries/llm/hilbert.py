"""Sharding by Hilbert-curve order, in DataFrame functions only.

Several metadata dimensions are quantised at approximate quantiles, the cell of each row gets
its place on the Hilbert curve, and the rows, sorted along the curve, are cut into runs. The
global order needs no global sort: rows are counted per curve cell, the counts are summed along
the curve (coarse cells first, then fine cells within each), and a row's rank is its cell's
offset plus its number within the cell. Cells include quantiles of the id, so no value of the
other dimensions, not even one that holds a third of all rows, makes a large cell.

Laws: ``rows`` (run lengths differ by one at most) and ``bytes`` (runs of near equal size).
Defined results: null text has size 8; nulls in a dimension take its lowest cell; equal rows
are ordered among themselves arbitrarily but get different slots; an empty table gives no rows;
columns named ``shard`` or ``slot`` are replaced by the result.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..runtime import written

SHARDS = 24
BITS = 5
COARSE_BITS = 10


def gray_tables(n: int) -> tuple[list[int], list[int], list[int]]:
    """Inverse Gray code, entry corner and direction of each subcube of an n-cube."""
    size = 1 << n
    inverse = [0] * size
    for i in range(size):
        inverse[i ^ (i >> 1)] = i
    entry = [0 if i == 0 else (2 * ((i - 1) // 2)) ^ (2 * ((i - 1) // 2) >> 1) for i in range(size)]
    ones = lambda i: next(k for k in range(n + 1) if not (i >> k) & 1)
    way = [0 if i == 0 else ones(i - 1) % n if i % 2 == 0 else ones(i) % n for i in range(size)]
    return inverse, entry, way


def hilbert_index(dims: list[Column], bits: int) -> Column:
    """Place on the Hilbert curve of a cell given by ``bits``-bit coordinates."""
    n = len(dims)
    full = (1 << n) - 1
    inverse, entry, way = (F.array(*map(F.lit, t)) for t in gray_tables(n))
    left = lambda x, k: (F.call_function("shiftleft", x, k)).bitwiseOR(F.call_function("shiftright", x, F.lit(n) - k)).bitwiseAND(F.lit(full))
    right = lambda x, k: (F.call_function("shiftright", x, k)).bitwiseOR(F.call_function("shiftleft", x, F.lit(n) - k)).bitwiseAND(F.lit(full))
    digit = lambda level: reduce(lambda a, b: a.bitwiseOR(b), [F.call_function("shiftleft", F.call_function("shiftright", d, level).bitwiseAND(F.lit(1)), F.lit(i)) for i, d in enumerate(dims)])
    digits = F.transform(F.sequence(F.lit(bits - 1), F.lit(0), F.lit(-1)), lambda level: digit(level))

    def step(acc: Column, l: Column) -> Column:
        w = F.element_at(inverse, right(l.bitwiseXOR(acc["e"]), acc["d"] + 1) + 1)
        return F.struct(
            F.call_function("shiftleft", acc["h"], F.lit(n)).bitwiseOR(w.cast("bigint")).alias("h"),
            acc["e"].bitwiseXOR(left(F.element_at(entry, w + 1), acc["d"] + 1)).alias("e"),
            ((acc["d"] + F.element_at(way, w + 1) + 1) % n).alias("d"),
        )

    zero = F.struct(F.lit(0).cast("bigint").alias("h"), F.lit(0).alias("e"), F.lit(0).alias("d"))
    return F.aggregate(digits, zero, step, lambda a: a["h"])


def shared_prefix(a: str | None, b: str | None) -> int:
    """Bytes that the least and the largest string, and so all, begin with."""
    x, y = (a or "").encode(), (b or "").encode()
    return next((i for i, (u, v) in enumerate(zip(x, y)) if u != v), min(len(x), len(y)))


def as_number(c: Column, dtype: str, skip: int = 0) -> Column:
    """Order-preserving number of a value; strings by the seven bytes behind the ``skip`` that all share."""
    if dtype == "string":
        return F.conv(F.hex(F.substring(F.rpad(F.coalesce(c, F.lit("")).cast("binary"), skip + 7, F.lit(b"\0")), skip + 1, 7)), 16, 10).cast("bigint")
    return c.cast("double") if dtype in ("float", "double") or dtype.startswith("decimal") else c.cast("bigint")


def quantised(df: DataFrame, dims: list[str], bits: int) -> list[Column]:
    """Quantile cell (0 to 2**bits - 1) of each dimension; the cut points are the only thing collected."""
    types = dict(df.dtypes)
    strings = [d for d in dims if types[d] == "string"]
    ends = df.agg(*(f(f"`{d}`") for d in strings for f in (F.min, F.max))).first() if strings else []
    skips = {d: shared_prefix(ends[2 * i], ends[2 * i + 1]) for i, d in enumerate(strings)}
    numbers = [as_number(F.col(f"`{d}`"), types[d], skips.get(d, 0)) for d in dims]
    shares = [i / (1 << bits) for i in range(1, 1 << bits)]
    cuts = df.agg(*(F.percentile_approx(x, shares, 1000).alias(f"c{i}") for i, x in enumerate(numbers))).first()

    def cell(x: Column, points: list) -> Column:
        # a lambda of one argument: a second one would be the place in the array
        return F.when(x.isNull(), F.lit(0)).otherwise(F.size(F.filter(F.array(*map(F.lit, points)), lambda p: p <= x))) if points else F.lit(0)

    return [cell(x, sorted(set(cuts[i] or []))) for i, x in enumerate(numbers)]


def shard_rows(df: DataFrame, dims: list[str], tie: list[Column], weight: Column | None = None, shards: int = SHARDS, bits: int = BITS) -> DataFrame:
    """``df`` with ``shard`` and ``slot``; ``weight`` None cuts by rows, else by its running sum.

    ``df`` should be a written table: it is read three times.
    """
    placed = df.drop("shard", "slot").withColumns({"_h": hilbert_index(quantised(df, dims, bits), bits), "_w": (weight if weight is not None else F.lit(1)).cast("bigint")})
    placed = written(placed, "hilbert")
    cells = placed.groupBy("_h").agg(F.sum("_w").alias("w"), F.count(F.lit(1)).alias("n"))
    cells = written(cells.withColumn("_g", F.shiftright("_h", max(0, bits * len(dims) - COARSE_BITS))), "hilbert-cells")
    before = lambda c, w: F.coalesce(F.sum(c).over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    along = Window.orderBy("_g")  # at most 2**COARSE_BITS rows
    coarse = cells.groupBy("_g").agg(F.sum("w").alias("w"), F.sum("n").alias("n")).select("_g", before("w", along).alias("gw"), before("n", along).alias("gn"))
    within = Window.partitionBy("_g").orderBy("_h")
    offsets = cells.select("_g", "_h", before("w", within).alias("cw"), before("n", within).alias("cn")).join(coarse, "_g").select("_h", (F.col("gw") + F.col("cw")).alias("_ow"), (F.col("gn") + F.col("cn")).alias("_on"))
    total = cells.agg(F.sum("w").alias("w"), F.sum("n").alias("n")).first()
    if not total["n"]:
        return df.withColumns({"shard": F.lit(0), "slot": F.lit(0).cast("bigint")})
    inside = Window.partitionBy("_h").orderBy(*tie)
    ranked = placed.join(offsets, "_h").withColumns({"_rank": F.col("_on") + F.row_number().over(inside) - 1})
    if weight is None:
        ranked = ranked.withColumn("shard", F.expr(f"(_rank * {shards}) div {total['n']}").cast("int"))
        return ranked.withColumn("slot", F.col("_rank") - F.expr(f"(shard * {total['n']}L + {shards - 1}) div {shards}")).drop("_h", "_w", "_rank", "_ow", "_on")
    ranked = ranked.withColumn("shard", F.least(F.lit(shards - 1), F.expr(f"((_ow + {0}) * {shards}) div {max(1, total['w'])}").cast("int")))
    sums = F.sum("_w").over(inside.rowsBetween(Window.unboundedPreceding, -1))
    ranked = ranked.withColumn("_before", F.col("_ow") + F.coalesce(sums, F.lit(0))).withColumn("shard", F.least(F.lit(shards - 1), F.expr(f"(_before * {shards}) div {max(1, total['w'])}").cast("int")))
    ranked = written(ranked.drop("_h", "_w", "_ow", "_on", "_before"), "hilbert-ranked")
    first = ranked.groupBy("shard").agg(F.min("_rank").alias("_first"))  # one row per shard
    return ranked.join(F.broadcast(first), "shard").withColumn("slot", F.col("_rank") - F.col("_first")).drop("_rank", "_first")


def op7_hilbert_sharding(spark, sf_dir: str) -> DataFrame:
    """Contract digest: documents in Hilbert order of language, source, size and id, cut by rows."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    text = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    meta = written(docs.select("doc_id", "lang", "source", (F.octet_length(text) + 8).cast("bigint").alias("size"), F.crc32(text).alias("text_crc32")), "documents-meta")
    tie = [F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")), F.col("doc_id"), F.col("text_crc32"), F.col("size")]
    cut = shard_rows(meta, ["lang", "source", "size", "doc_id"], tie)
    return cut.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", F.col("slot").cast("bigint").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
