"""Benchmark decontamination with an Aho-Corasick automaton over normalised item windows.

A-Z become lower case; words are runs of ASCII letters, digits and characters above U+007F. A
pattern is ``window`` consecutive words of an item, joined by single spaces and enclosed in
spaces, so a match always falls on word borders. Each text is scanned once per block of
patterns; the blocks are cut by a fixed number of pattern bytes, so what is broadcast has a
bound whatever the size of the benchmark, and one block is the usual case.

Defined results: null or empty text has no words and no hits; an item without words has no
window; items with a null id count as hits but not as items; repeated items count once; a text
of repeated rows is judged row by row.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import ship_code
from .textbatch import KEPT, code_points, worker_task

WINDOW = 10
#: Pattern bytes in one automaton; more patterns make more blocks.
BLOCK_BYTES = 8 << 20

#: Fixed: A-Z to a-z, other ASCII outside a-z and 0-9 to a space, the rest unchanged.
FOLD = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 97 <= c <= 122 or 48 <= c <= 57 else 32 for c in range(256))
WORD = re.compile(rb"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")


def normal_words(text: str | None) -> list[bytes]:
    """Normalised words of a text."""
    return (text or "").encode("utf-8", "surrogatepass").translate(FOLD).split()


def patterns(items: list[tuple[object, str | None]], window: int) -> dict[str, tuple[int, list[str]]]:
    """Pattern text -> (its words, ids of the items that hold it)."""
    out: dict[str, tuple[int, set[str]]] = {}
    for ident, text in items:
        w = normal_words(text)
        for i in range(max(1, len(w) - window + 1) if w else 0):
            part = w[i : i + window]
            ids = out.setdefault(f" {b' '.join(part).decode()} ", (len(part), set()))[1]
            if ident is not None:
                ids.add(str(ident))
    return {k: (n, sorted(ids)) for k, (n, ids) in out.items()}


@lru_cache(maxsize=2)
def _automaton(block: tuple):
    import ahocorasick

    a = ahocorasick.Automaton()
    for text, words, ids in block:
        a.add_word(text, (words, ids))
    a.make_automaton()
    return a


KEPT["decontaminate"] = _automaton.cache_clear


def scan(text: str | None, automaton) -> tuple[int, np.ndarray, set[str]]:
    """Words of the text, a flag for each word that a pattern covers, ids of the items found."""
    w = normal_words(text)
    ids: set[str] = set()
    flat = f" {b' '.join(w).decode()} "
    found = list(automaton.iter(flat)) if w else []
    hit = np.zeros(len(w) + 1 if found else 0, np.int64)
    if found:
        spaces = np.flatnonzero(np.frombuffer(flat.encode("utf-32-le"), np.uint32) == 32)
        for end, (n, found_ids) in found:
            last = int(np.searchsorted(spaces, end)) - 1
            hit[last - n + 1] += 1
            hit[last + 1] -= 1
            ids.update(found_ids)
    return len(w), (np.cumsum(hit[:-1]) > 0) if found else np.zeros(len(w), bool), ids


def original_spans(text: str, hit: np.ndarray) -> list[tuple[int, int]]:
    """Runs of hit words as code point spans of the original text, end exclusive."""
    raw = text.encode("utf-8", "surrogatepass")
    words = [m.span() for m in WORD.finditer(raw)]
    edges = np.flatnonzero(np.diff(np.concatenate(([0], hit.astype(np.int8), [0]))))
    spans = [(words[a][0], words[b - 1][1]) for a, b in zip(edges[::2], edges[1::2])]
    at = code_points(raw, [p for s in spans for p in s])
    return [(at[a], at[b]) for a, b in spans]


def blocks(benchmark: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> Iterator[tuple]:
    """Pattern blocks of at most ``block_bytes`` (or one pattern), streamed through the driver."""
    part, size = {}, 0
    rows = benchmark.select("item_id", "text").toLocalIterator()
    for row in rows:
        for k, (n, ids) in patterns([(row["item_id"], row["text"])], window).items():
            old = part.get(k)
            size += 0 if old else len(k.encode())
            part[k] = (n, tuple(sorted({*ids, *(old[1] if old else ())})))
        if size >= block_bytes:
            yield tuple((k, *v) for k, v in part.items())
            part, size = {}, 0
    yield tuple((k, *v) for k, v in part.items())


def hits(docs: DataFrame, block: tuple, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """One row per text: kept columns, ``n_words``, hit word runs, original spans, item ids found."""
    ship_code(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(block)
    source = docs.select(*dict.fromkeys([*keep, "text"]))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.select(*keep).schema)
    kept = list(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = _automaton(shared.value) if shared.value else None
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                n, runs, spans, ids = [], [], [], []
                for text in part.column("text").to_pylist():
                    words, hit, found = scan(text, machine) if machine else (len(normal_words(text)), np.zeros(0, bool), set())
                    edges = np.flatnonzero(np.diff(np.concatenate(([0], hit.astype(np.int8), [0]))))
                    n.append(words)
                    runs.append(edges.tolist())
                    spans.append([x for s in original_spans(text, hit) for x in s] if len(edges) else [])
                    ids.append(sorted(found))
                arrays = [part.column(c) for c in kept] + [pa.array(n, pa.int64()), pa.array(runs, pa.list_(pa.int32())), pa.array(spans, pa.list_(pa.int32())), pa.array(ids, pa.list_(pa.string()))]
                yield pa.RecordBatch.from_arrays(arrays, [*kept, "n_words", "word_runs", "spans", "items"])

    return source.mapInArrow(worker_task("decontaminate", run), f"{schema}, n_words bigint, word_runs array<int>, spans array<int>, items array<string>")


def merged_runs(runs: list[list[int]]) -> list[int]:
    """Union of word runs from several blocks."""
    out: list[int] = []
    for a, b in sorted((r[i], r[i + 1]) for r in runs for i in range(0, len(r), 2)):
        if out and a <= out[-1]:
            out[-1] = max(out[-1], b)
        else:
            out += [a, b]
    return out


def digest(items: list[str]) -> str:
    """SHA-256 of ids sorted as strings and joined by commas."""
    return hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()


def decontaminate(docs: DataFrame, benchmark: DataFrame, keep: tuple[str, ...] = ("doc_id",), window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Kept columns, ``n_words``, ``n_hit``, ``word_runs``, ``spans``, ``items`` of every text.

    With more than one block the scans are joined row by row on a generated row id that is
    written first, so texts with repeated or null ids stay apart.
    """
    parts = list(blocks(benchmark, window, block_bytes))
    size = lambda c: F.aggregate(F.sequence(F.lit(0), F.size(c) - 2, F.lit(2)), F.lit(0).cast("bigint"), lambda s, i: s + F.element_at(c, i + 2) - F.element_at(c, i + 1))
    n_hit = F.when(F.size("word_runs") > 0, size(F.col("word_runs"))).otherwise(F.lit(0).cast("bigint"))
    if len(parts) == 1:
        return hits(docs, parts[0], keep).withColumn("n_hit", n_hit)
    from ..runtime import written

    rows = written(docs.select(*keep, "text").withColumn("_row", F.monotonically_increasing_id()), "decontaminate")
    out = None
    for p in parts:
        one = hits(rows, p, (*keep, "_row"))
        out = one if out is None else out.unionByName(one)
    merge = F.udf(merged_runs, "array<int>")
    found = out.groupBy("_row").agg(F.max("n_words").alias("n_words"), F.collect_list("word_runs").alias("all_runs"), F.collect_list("spans").alias("all_spans"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
    found = found.withColumns({"word_runs": merge("all_runs"), "spans": merge("all_spans")}).drop("all_runs", "all_spans")
    return rows.drop("text").join(found, "_row").drop("_row").withColumn("n_hit", n_hit)


def op5_decontamination(spark, sf_dir: str) -> DataFrame:
    """Contract digest of :func:`decontaminate` over all documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    return decontaminate(docs, bench).select("doc_id", "n_words", "n_hit", F.size("items").cast("bigint").alias("n_items"), F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))
