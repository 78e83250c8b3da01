"""Integer features of episodes: word histograms of sub-vectors, codes, levels and spreads.

An episode of whole numbers is filled (last reading, before the first the next), cut into
sub-vectors of equal length, and each piece becomes three numbers: the code of its histogram of
two-symbol words, its level (mean) and its spread (variance), all by integer division. A table
row of the probe's histogram against every codeword then estimates the squared distance of two
pieces: the difference of levels, and the spreads as far as the words differ. Everything is exact
integer arithmetic, so SQL computes the same numbers.

The codes are made by array operations over Arrow batches, one pass over the values; queries use
them in generated code only.
"""

from __future__ import annotations

from collections.abc import Iterator
from statistics import NormalDist

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..runtime import ship_code
from ..settings import DEFAULT


def filled(values: np.ndarray, known: np.ndarray) -> np.ndarray:
    """Rows with missing entries replaced by the last reading, before the first by the next; 0 without any."""
    at = np.where(known, np.arange(values.shape[1]), -1)
    last = np.maximum.accumulate(at, axis=1)
    first = np.argmax(known, axis=1)[:, None]
    return np.where(known.any(axis=1)[:, None], np.take_along_axis(values, np.where(last < 0, first, last), 1), 0)


def words(piece: np.ndarray, window: int, segments: int, alphabet: int) -> np.ndarray:
    """Number of the word of every window of every row; symbols compare segment means with the piece's mean."""
    size, part = piece.shape[1], max(1, window // segments)
    total = np.concatenate((np.zeros((len(piece), 1), np.int64), np.cumsum(piece, axis=1)), axis=1)
    whole = total[:, -1:]
    n = max(1, size - window + 1)
    out = np.zeros((len(piece), n), np.int64)
    if alphabet > 2:
        mean = whole / size
        sd = np.sqrt(((piece - mean) ** 2).mean(axis=1, keepdims=True))
        cuts = [NormalDist().inv_cdf(i / alphabet) for i in range(1, alphabet)]
    for s in range(segments):
        a = np.minimum(np.arange(n) + s * part, size)
        b = np.minimum(a + part, size)
        sums = total[:, b] - total[:, a]
        if alphabet == 2:
            symbol = (sums * size >= whole * (b - a)).astype(np.int64)
        else:
            z = np.where(sd > 0, (sums / np.maximum(b - a, 1) - mean) / np.where(sd > 0, sd, 1), 0.0)
            symbol = sum((z >= c).astype(np.int64) for c in cuts)
        out = out * alphabet + symbol
    return out


def pieces(values: np.ndarray, known: np.ndarray, sv: int, window: int, segments: int = DEFAULT.segments, alphabet: int = DEFAULT.alphabet) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Histograms (rows x sv x words), levels and spreads (rows x sv) of episodes of one length."""
    whole = filled(values, known)
    n, m = whole.shape
    n_words = alphabet**segments
    hist, level, spread = np.zeros((n, sv, n_words), np.int64), np.zeros((n, sv), np.int64), np.zeros((n, sv), np.int64)
    for p in range(sv):
        piece = whole[:, p * m // sv : (p + 1) * m // sv]
        if not piece.shape[1]:
            continue
        w = words(piece, window, segments, alphabet)
        for k in range(n_words):
            hist[:, p, k] = (w == k).sum(axis=1)
        level[:, p] = piece.sum(axis=1) // piece.shape[1]
        spread[:, p] = ((piece - level[:, p : p + 1]) ** 2).sum(axis=1) // piece.shape[1]
    return hist, level, spread


def by_length(vals: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(rows, values, known) for every length among the lists of an Arrow column."""
    offsets = vals.offsets.to_numpy()
    flat = vals.values
    known = ~np.asarray(flat.is_null())
    data = np.asarray(flat.cast(pa.float64()).fill_null(0.0)) if pa.types.is_floating(flat.type) else np.asarray(flat.fill_null(0).cast(pa.int64()))
    data = np.rint(data).astype(np.int64)
    sizes = np.diff(offsets)
    for m in np.unique(sizes):
        rows = np.flatnonzero(sizes == m)
        at = offsets[rows][:, None] + np.arange(m)
        yield rows, data[at], known[at]


def histograms(flat: DataFrame, sv: int, window: int, segments: int = DEFAULT.segments, alphabet: int = DEFAULT.alphabet, keep: tuple[str, ...] = ("sid", "idx", "start")) -> DataFrame:
    """Kept columns, piece, hist, level, spread of every sub-vector of ``flat``."""
    ship_code(flat.sparkSession)
    source = flat.select(*keep, "vals")
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.select(*keep).schema)
    kept = list(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, values, known in by_length(batch.column("vals")):
                hist, level, spread = pieces(values, known, sv, window, segments, alphabet)
                take = pa.array(np.repeat(rows, sv))
                lists = pa.ListArray.from_arrays(np.arange(0, hist.size + 1, hist.shape[2], dtype=np.int32), pa.array(hist.ravel()))
                yield pa.RecordBatch.from_arrays([batch.column(c).take(take) for c in kept] + [pa.array(np.tile(np.arange(sv, dtype=np.int32), len(rows))), lists, pa.array(level.ravel()), pa.array(spread.ravel())], [*kept, "piece", "hist", "level", "spread"])

    return source.mapInArrow(run, f"{schema}, piece int, hist array<bigint>, level bigint, spread bigint")


def nearest(hist: np.ndarray, book: np.ndarray) -> np.ndarray:
    """Number of the nearest codeword of every histogram, the lower one on ties."""
    return np.argmin(((hist[..., None, :] - book) ** 2).sum(-1), axis=-1)


def coded(flat: DataFrame, sv: int, window: int, book: list[list[float]], segments: int = DEFAULT.segments, alphabet: int = DEFAULT.alphabet) -> DataFrame:
    """sid, car, idx, start, len and, for every piece p, columns code_p, level_p, spread_p; no shuffle."""
    keep = ["sid", "car", "idx", "start", "len"]
    ship_code(flat.sparkSession)
    source = flat.select(*keep, "vals")
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.select(*keep).schema)
    names = [f"{c}_{p}" for p in range(sv) for c in ("code", "level", "spread")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codebook = np.array(book)
        for batch in batches:
            for rows, values, known in by_length(batch.column("vals")):
                hist, level, spread = pieces(values, known, sv, window, segments, alphabet)
                code = nearest(hist, codebook).astype(np.int32)
                columns = [pa.array(x[:, p]) for p in range(sv) for x in (code, level, spread)]
                yield pa.RecordBatch.from_arrays([batch.column(c).take(pa.array(rows)) for c in keep] + columns, keep + names)

    return source.mapInArrow(run, schema + "".join(f", code_{p} int, level_{p} bigint, spread_{p} bigint" for p in range(sv)))


def frequent_codebook(hist: DataFrame, size: int = DEFAULT.codebook) -> list[list[int]]:
    """The most frequent histograms, at most ``size``, ties in their own order: what the driver holds."""
    rows = hist.groupBy("hist").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "hist").limit(size).collect()
    return [list(r["hist"]) for r in rows]


def tables(vals: list[list[int | None]], sv: int, window: int, book: list[list[float]], segments: int = DEFAULT.segments, alphabet: int = DEFAULT.alphabet) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each probe episode and piece: squared distance of its histogram to every codeword, level, spread."""
    codebook = np.array(book)
    lut, levels, spreads = np.zeros((len(vals), sv, len(book)), np.int64), np.zeros((len(vals), sv), np.int64), np.zeros((len(vals), sv), np.int64)
    for rows, values, known in by_length(pa.array([[None if v is None else int(round(v)) for v in x] for x in vals], pa.list_(pa.int64()))):
        hist, levels[rows], spreads[rows] = pieces(values, known, sv, window, segments, alphabet)
        lut[rows] = np.rint(((hist[:, :, None, :] - codebook) ** 2).sum(-1)).astype(np.int64)
    return lut, levels, spreads


def distance(sv: int, n_windows: int) -> Column:
    """Feature distance on the scale of the exact distance key, from columns of a coded and a probe row.

    Histograms of ``n_windows`` words differ by 2 * n_windows**2 at most, which counts the two
    spreads in full.
    """
    parts = [f"(q_level_{p} - level_{p}) * (q_level_{p} - level_{p}) + (get(lut_{p}, code_{p}) * (q_spread_{p} + spread_{p})) div {2 * n_windows * n_windows}L" for p in range(sv)]
    return F.expr(f"(1000 * ({' + '.join(parts)})) div {sv}L")


def coding_error(hist: DataFrame, book: list[list[float]]) -> DataFrame:
    """(error): mean distance of the histograms to their nearest codewords."""
    words_ = F.array(*(F.array(*(F.lit(float(x)) for x in c)) for c in book))
    gap = lambda c: F.aggregate(F.zip_with("hist", c, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)
    return hist.agg(F.avg(F.sqrt(F.array_min(F.transform(words_, gap)))).alias("error"))
