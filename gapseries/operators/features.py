"""Bottom layer of the index: symbol histograms of sub-vectors, a codebook, codes and table distances."""

from __future__ import annotations

from statistics import NormalDist

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import let
from ..settings import DEFAULT


def sub_vectors(vals: Column, m: int, sv: int) -> Column:
    """``sv`` pieces of equal length."""
    size = m // sv
    return F.transform(F.sequence(F.lit(0), F.lit(sv - 1)), lambda i: F.slice(vals, i * size + 1, size))


def breakpoints(alphabet: int) -> list[float]:
    """Normal quantiles that give all symbols the same share."""
    return [NormalDist().inv_cdf(i / alphabet) for i in range(1, alphabet)]


def histogram(piece: Column, size: int, window: int, segments: int = DEFAULT.segments, alphabet: int = DEFAULT.alphabet) -> Column:
    """Shares of the words of segment symbols over all windows of a piece; ``alphabet ** segments`` entries."""
    part = window // segments
    cuts = breakpoints(alphabet)
    n = size - window + 1
    total = lambda a: F.aggregate(a, F.lit(0.0), lambda s, x: s + x.cast("double"))
    mean = lambda a: total(a) / F.size(a)

    def symbol(x: Column) -> Column:
        return sum((F.when(x >= c, 1).otherwise(0) for c in cuts), F.lit(0))

    def word(z: Column, at: Column) -> Column:
        out = F.lit(0)
        for s in range(segments):
            out = out * alphabet + symbol(mean(F.slice(z, at + 1 + s * part, part)))
        return out

    def shares(words: Column) -> Column:
        return F.transform(F.sequence(F.lit(0), F.lit(alphabet**segments - 1)), lambda w: F.size(F.filter(words, lambda x: x == w)) / n)

    def scaled(p: Column, c: Column) -> Column:
        sd = F.sqrt(total(F.transform(p, lambda x: (x - c) * (x - c))) / F.size(p))
        return let(sd, lambda s: F.transform(p, lambda x: F.when(s > 0, (x - c) / s).otherwise(0.0)))

    normal = let(piece, lambda p: let(mean(p), lambda c: scaled(p, c)))
    return let(normal, lambda z: let(F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda at: word(z, at)), shares))


def histograms(flat: DataFrame, m: int, sv: int, window: int, segments: int = DEFAULT.segments, alphabet: int = DEFAULT.alphabet, fill: str = "linear") -> DataFrame:
    """(sid, idx, start, piece, hist, level) of every sub-vector; ``level`` is the piece's mean."""
    from .extract import filled

    size = m // sv
    level = lambda v: F.aggregate(v, F.lit(0.0), lambda s, x: s + x.cast("double")) / F.size(v)
    pieces = let(filled(F.col("vals"), fill), lambda v: F.transform(sub_vectors(v, m, sv), lambda p: F.struct(histogram(p, size, window, segments, alphabet).alias("hist"), level(p).alias("level"))))
    # the generator below keeps later plans from computing a histogram more than once
    return flat.select("sid", "idx", "start", F.posexplode(pieces).alias("piece", "x")).select("sid", "idx", "start", "piece", "x.hist", "x.level")


def frequent_codebook(hist: DataFrame, size: int = DEFAULT.codebook) -> list[list[float]]:
    """The most frequent histograms, at most ``size``: what the driver holds and the plans carry as a literal."""
    rows = hist.groupBy("hist").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "hist").limit(size).collect()
    return [list(r["hist"]) for r in rows]


def kmeans_codebook(hist: DataFrame, size: int = DEFAULT.codebook, seed: int = 7) -> list[list[float]]:
    """Centres of a seeded k-means over the histograms."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    model = KMeans(k=size, seed=seed).fit(hist.select(array_to_vector("hist").alias("features")))
    return [list(map(float, c)) for c in model.clusterCenters()]


def squared(a: Column, b: Column) -> Column:
    """Squared Euclidean distance of two arrays."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)


def encode(hist: DataFrame, codebook: list[list[float]]) -> DataFrame:
    """(sid, idx, start, codes, levels): nearest codeword of every piece, the lower number on ties."""
    book = F.array(*(F.array(*map(F.lit, c)) for c in codebook))
    ranked = F.array_min(F.transform(book, lambda c, i: F.struct(squared(F.col("hist"), c).alias("d"), i.alias("code"))))
    coded = hist.select("sid", "idx", "start", "piece", ranked["code"].alias("code"), "level")
    cells = F.array_sort(F.collect_list(F.struct("piece", "code", "level")))
    return coded.groupBy("sid", "idx", "start").agg(cells.alias("c")).select("sid", "idx", "start", F.transform("c", lambda x: x["code"]).alias("codes"), F.transform("c", lambda x: x["level"]).alias("levels"))


def coded(flat: DataFrame, m: int, sv: int, window: int, codebook: list[list[float]], fill: str = "linear") -> DataFrame:
    """(sid, car, idx, start, len, cells): code and level of every piece, without a shuffle; ties go to the lower code."""
    from .extract import filled

    size = m // sv
    book = F.array(*(F.array(*map(F.lit, c)) for c in codebook))

    def nearest(h: Column) -> Column:
        return F.array_min(F.transform(book, lambda c, i: F.struct(squared(h, c).alias("d"), i.alias("code"))))["code"]

    def cell(p: Column) -> Column:
        level = F.aggregate(p, F.lit(0.0), lambda s, x: s + x.cast("double")) / F.size(p)
        return F.struct(let(histogram(p, size, window), nearest).alias("code"), level.alias("level"))

    cells = let(filled(F.col("vals"), fill), lambda v: F.transform(sub_vectors(v, m, sv), cell))
    return flat.select("sid", "car", "idx", "start", "len", cells.alias("cells"))


def coding_error(hist: DataFrame, codebook: list[list[float]]) -> DataFrame:
    """(error): mean distance of the histograms to their nearest codewords."""
    book = F.array(*(F.array(*map(F.lit, c)) for c in codebook))
    least = F.array_min(F.transform(book, lambda c: squared(F.col("hist"), c)))
    return hist.agg(F.avg(F.sqrt(least)).alias("error"))


def lookup_tables(probe_hist: DataFrame, codebook: list[list[float]]) -> DataFrame:
    """(probe_id, q_idx, lut, q_levels): distance of each piece of a probe episode to every codeword."""
    book = F.array(*(F.array(*map(F.lit, c)) for c in codebook))
    row = probe_hist.select(F.col("sid").alias("probe_id"), F.col("idx").alias("q_idx"), F.col("start").alias("q_start"), "piece", F.transform(book, lambda c: squared(F.col("hist"), c)).alias("d"), "level")
    cells = F.array_sort(F.collect_list(F.struct("piece", "d", "level")))
    return row.groupBy("probe_id", "q_idx", "q_start").agg(cells.alias("c")).select("probe_id", "q_idx", "q_start", F.transform("c", lambda x: x["d"]).alias("lut"), F.transform("c", lambda x: x["level"]).alias("q_levels"))


def lut_distance(lut: Column, codes: Column) -> Column:
    """Feature distance by table lookups only."""
    return F.sqrt(F.aggregate(F.zip_with(lut, codes, lambda row, c: F.get(row, c)), F.lit(0.0), lambda s, x: s + x))


def feature_distance(lut: Column, codes: Column, q_levels: Column, levels: Column, weight: float = 1.0) -> Column:
    """Table distance with the difference of levels, which symbols leave out; in units of the level."""
    shift = F.aggregate(F.zip_with(q_levels, levels, lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, x: s + x) / F.size(levels)
    return F.sqrt(shift) * weight + lut_distance(lut, codes)
