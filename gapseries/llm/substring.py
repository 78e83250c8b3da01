"""Substring deduplication over the De Bruijn graph of token windows.

Edges are windows of ``WINDOW`` consecutive words; an edge is repeated if it starts in two
documents. Words are never shipped for edges that cannot repeat: every window holds a minimiser,
the ``ANCHOR``-word gram of least hash, and equal windows hold equal ones, so consecutive windows
of one minimiser form a path that is followed further only if its minimiser occurs in two
documents. The windows of those paths are counted by 128-bit fingerprints, each repeated edge
gets the coordinates of its first source (least doc_id, then place), a join carries them back to
all occurrences, and neighbouring occurrences with neighbouring sources compact into spans. Two
independently seeded 64-bit fingerprints at the source coordinates verify an occurrence.

Scale. Whole copies are settled by one digest per document and leave the graph except for the
first. All counts are map-side combined; the joins are against written tables of distinct keys,
so that a passage in a third of all documents is split over tasks. Spans of one document are
the only thing gathered per group.

Defined results: a null or empty text has no words and loses none; a null doc_id is no source and
loses nothing; rows that repeat a doc_id are judged one by one and never remove from each other.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import discard, ship_code, written
from .textbatch import gram_hashes, ragged, slices, utf8, word_bounds, word_hashes, worker_task

WINDOW = 50
ANCHOR = 20


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every ``width`` consecutive values."""
    size, cur = 1, x
    while size * 2 <= width:
        cur = np.minimum(cur[:-size], cur[size:])
        size *= 2
    n = len(x) - width + 1
    return np.minimum(cur[:n], cur[width - size : width - size + n])


def paths(words: np.ndarray, first: np.ndarray, window: int, anchor: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Text, first window (within the text) and minimiser of every maximal run of windows with one minimiser."""
    if len(words) < window:
        z = np.zeros(0, np.int64)
        return z, z, z
    least = sliding_min(gram_hashes(words, anchor, 1), window - anchor + 1)
    row = np.repeat(np.arange(len(first) - 1), np.diff(first))
    at = np.flatnonzero(row[: len(least)] == row[window - 1 :])
    value = least[at]
    fresh = np.ones(len(at), bool)
    fresh[1:] = (value[1:] != value[:-1]) | (row[at[1:]] != row[at[:-1]])
    start = at[fresh]
    return row[start], start - first[row[start]], value[fresh].view(np.int64)


def digest_of(raw: bytes) -> bytes:
    """SHA-256 of the words of a UTF-8 text joined by one space."""
    return hashlib.sha256(b" ".join(raw.split())).digest()


def row_key(digest: bytes) -> int:
    """64-bit key that tells rows with one doc_id apart."""
    return int.from_bytes(digest[:8], "little", signed=True)


def encoded(text: str | None) -> bytes:
    """UTF-8 of a text, empty for null."""
    return (text or "").encode("utf-8", "surrogatepass")


def describe(docs: DataFrame, window: int, anchor: int) -> DataFrame:
    """doc_id, row key, number of words, digest, minimisers and starts of the paths of every text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                data, offsets = utf8(part.column("text"))
                starts, ends, first = word_bounds(data, offsets)
                row, start, value = paths(word_hashes(data, starts, ends), first, window, anchor)
                cut = np.searchsorted(row, np.arange(part.num_rows + 1))
                raw = data.tobytes()
                digests = [digest_of(raw[a:b]) for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist())]
                lists = lambda x, t: pa.ListArray.from_arrays(pa.array(cut, pa.int32()), pa.array(x, t))  # noqa: E731, B023
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([row_key(d) for d in digests], pa.int64()), pa.array(np.diff(first), pa.int64()), pa.array(digests, pa.binary()), lists(value, pa.int64()), lists(start, pa.int32())], ["doc_id", "rk", "n_words", "digest", "anchors", "starts"])

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(worker_task("substring", run), "doc_id bigint, rk bigint, n_words bigint, digest binary, anchors array<bigint>, starts array<int>")


def edges_of(texts: DataFrame, window: int) -> DataFrame:
    """Fingerprints, document and place of every window on the followed paths of ``texts``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                data, offsets = utf8(part.column("text"))
                starts, ends, first = word_bounds(data, offsets)
                one, two = (gram_hashes(word_hashes(data, starts, ends, seed), window, seed).view(np.int64) for seed in (21, 22))
                runs = part.column("runs")
                flat = runs.flatten()
                from_, length = (flat.field(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in (0, 1))
                text = np.repeat(np.arange(part.num_rows), np.diff(runs.offsets.to_numpy()))
                place = ragged(from_, length)
                owner = np.repeat(text, length)
                at = place + first[owner]
                take = lambda c: pa.array(part.column(c).to_numpy(zero_copy_only=False)[owner], pa.int64())  # noqa: E731, B023
                yield pa.RecordBatch.from_arrays([pa.array(one[at]), pa.array(two[at]), take("doc_id"), take("rk"), pa.array(place, pa.int32())], ["h1", "h2", "doc_id", "rk", "place"])

    return texts.mapInArrow(worker_task("substring", run), "h1 bigint, h2 bigint, doc_id bigint, rk bigint, place int")


def compact(places: list[dict], window: int) -> list[tuple[int, int, int, int]]:
    """(first word, end, source doc_id, source place) of maximal runs of neighbouring windows with neighbouring sources."""
    out: list[list[int]] = []
    for p, s, q in sorted({(x["place"], x["source"], x["source_place"]) for x in places}):
        if out and p == out[-1][1] - window + 1 and s == out[-1][2] and q - p == out[-1][3] - out[-1][0]:
            out[-1][1] += 1
        else:
            out.append([p, p + window, s, q])
    return [tuple(x) for x in out]


def remove(texts: DataFrame, window: int) -> DataFrame:
    """doc_id, rk, spans, removed words and digest of the kept words of texts with repeated windows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n_removed, kept, spans = [], [], []
            for text, hits in zip(batch.column("text"), batch.column("hits")):
                words = encoded(text.as_py()).split()
                found = compact(hits.as_py(), window)
                gone = np.zeros(len(words), bool)
                for a, b, _, _ in found:
                    gone[a:b] = True
                n_removed.append(int(gone.sum()))
                kept.append(hashlib.sha256(b" ".join([words[i] for i in np.flatnonzero(~gone)])).hexdigest())
                spans.append([dict(zip(("start", "end", "source", "source_start"), s)) for s in found])
            kind = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("source", pa.int64()), ("source_start", pa.int32())]))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("rk"), pa.array(spans, kind), pa.array(n_removed, pa.int64()), pa.array(kept, pa.string())], ["doc_id", "rk", "spans", "n_removed", "kept_sha256"])

    return texts.mapInArrow(worker_task("substring", run), "doc_id bigint, rk bigint, spans array<struct<start:int,end:int,source:bigint,source_start:int>>, n_removed bigint, kept_sha256 string")


def substring_dedup(docs: DataFrame, window: int = WINDOW, anchor: int = ANCHOR) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256, spans (null for whole copies) and copy_of of every text."""
    ship_code(docs.sparkSession)
    base = written(describe(docs, window, anchor), "described")
    long = base.where(F.col("doc_id").isNotNull() & (F.col("n_words") >= window))
    copies = written(long.groupBy("digest").agg(F.min("doc_id").alias("least")), "digests")
    firsts = written(long.join(copies, "digest").where("doc_id = least").select("doc_id", "rk", "n_words", "anchors", "starts"), "firsts")
    steps = F.posexplode(F.arrays_zip("anchors", "starts")).alias("i", "step")
    rows = firsts.select("doc_id", "rk", "n_words", "starts", steps)
    after = F.coalesce(F.try_element_at("starts", F.col("i") + 2), (F.col("n_words") - window + 1).cast("int"))
    rows = rows.select(F.col("step.anchors").alias("anchor"), "doc_id", "rk", F.struct(F.col("step.starts").alias("start"), (after - F.col("step.starts")).alias("n")).alias("run"))
    repeated = written(rows.groupBy("anchor").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("b")).where("a < b").select("anchor"), "minimisers")
    followed = written(rows.join(repeated, "anchor").groupBy("doc_id", "rk").agg(F.collect_list("run").alias("runs")), "followed")

    def same_row(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = [row_key(digest_of(encoded(t.as_py()))) == k for t, k in zip(batch.column("text"), batch.column("rk").to_pylist())]
            yield batch.filter(pa.array(good, pa.bool_()))

    both = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").join(followed, "doc_id").select("doc_id", "rk", "text", "runs")
    texts = written(both.mapInArrow(worker_task("substring", same_row), both.schema), "followed-texts")
    discard(firsts, repeated, followed)
    edges = edges_of(texts, window)
    place = F.struct("doc_id", "place")
    sources = written(edges.groupBy("h1", "h2").agg(F.min(place).alias("s"), F.max("doc_id").alias("last")).where("s.doc_id < last").select("h1", "h2", F.col("s.doc_id").alias("source"), F.col("s.place").alias("source_place")), "edges")
    found = edges.join(sources, ["h1", "h2"]).where("source < doc_id")
    hits = written(found.groupBy("doc_id", "rk").agg(F.collect_list(F.struct("place", "source", "source_place")).alias("hits")), "hits")
    removed = written(remove(texts.select("doc_id", "rk", "text").join(hits, ["doc_id", "rk"]), window).dropDuplicates(["doc_id", "rk"]), "removed")
    discard(texts, sources, hits)
    every = base.select("doc_id", "rk", "n_words", "digest").join(copies, "digest", "left").join(removed, ["doc_id", "rk"], "left")
    copy = (F.col("doc_id") > F.col("least")) & (F.col("n_words") >= window)
    return every.select(
        "doc_id",
        "n_words",
        F.when(copy, F.col("n_words")).otherwise(F.coalesce("n_removed", F.lit(0))).cast("bigint").alias("n_removed"),
        F.when(copy, F.sha2(F.lit("").cast("binary"), 256)).otherwise(F.coalesce("kept_sha256", F.lower(F.hex("digest")))).alias("kept_sha256"),
        "spans",
        F.when(copy, F.col("least")).alias("copy_of"),
    )


def op1_substring_dedup(spark, sf_dir: str) -> DataFrame:
    """Contract digest of :func:`substring_dedup` over all documents."""
    return substring_dedup(spark.read.parquet(f"{sf_dir}/documents.parquet")).select("doc_id", "n_words", "n_removed", "kept_sha256")
