"""Near-duplicate detection with Order MinHash and banded alignment.

Words are runs of letters and digits, lower-cased. A text's shingles are ``SHINGLE`` consecutive
words, labelled by their occurrence number in the text. For each of ``BANDS`` permutations the
two smallest labelled shingles, taken in text order, make one key; texts that agree in a key are
candidates. Two texts are linked if their word edit similarity, 1 - distance / longer length, is
at least ``SIMILARITY``; the alignment behind it is banded by the edits that this allows. A
class is a connected component of links, named by its smallest doc_id.

Scale. Equal texts are one node from the start: nodes are 128-bit fingerprints of the words.
In each key's group every node is tried against up to ``PIVOTS`` pivots, so that a family of copies
is one component after work that grows with its rows. What then still has nodes of different
components is compared exactly: groups of equal members once, in blocks of ``BLOCK`` nodes, by
lengths and bags of words; only pairs that these allow are aligned. Every pair that shares a key
is thus aligned, ruled out by an exact bound, or already in one class; bounds of unlike texts in
one group are quadratic in the group, as numpy work in many tasks.

Defined results: texts without words (null, empty) are never linked and name their own class;
a null doc_id counts for no name; rows that repeat a doc_id get the class of their own text.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..runtime import discard, ship_code, written
from .textbatch import U64, gram_hashes, ragged, slices, splitmix, word_bounds, word_hashes, worker_task

SHINGLE = 5
SIMILARITY = 0.8
BANDS = 40
#: Pivots that a group tries before the rest is compared pair by pair, and the nodes of one block of that.
PIVOTS = 2
BLOCK = 1024
#: Ids that are sent to every executor at most; more are joined by an exchange.
SENT_IDS = 1_000_000
#: Buckets of a text's bag of words, by its number of words: the least width whose limit is not exceeded.
BAG_WIDTHS = ((512, 256), (2048, 1024), (1 << 62, 4096))

SEPARATOR = np.array([not (48 <= c <= 57 or 65 <= c <= 90 or 97 <= c <= 122 or c >= 128) for c in range(256)])
#: A shingle's hash and its place share one number; texts of up to 2**32 shingles keep both apart.
_PLACE_BITS = U64(32)
_PLACE = U64((1 << 32) - 1)
_TOP = U64((1 << 64) - 1)


def lowered(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of the lower-cased texts."""
    raw = [t.lower().encode("utf-8", "surrogatepass") if t else b"" for t in column.to_pylist()]
    offsets = np.concatenate(([0], np.cumsum([len(r) for r in raw]))).astype(np.int64)
    return np.frombuffer(b"".join(raw), np.uint8), offsets


def words_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes of the texts and each text's first word."""
    data, offsets = lowered(column)
    starts, ends, first = word_bounds(data, offsets, SEPARATOR)
    return word_hashes(data, starts, ends, 11), first


def fingerprints(words: np.ndarray, first: np.ndarray) -> list[bytes | None]:
    """128-bit fingerprint of each text's words; None without words."""
    raw = words.astype("<u8").tobytes()
    return [hashlib.blake2b(raw[8 * a : 8 * b], digest_size=16).digest() if b > a else None for a, b in zip(first[:-1].tolist(), first[1:].tolist())]


def labelled_shingles(words: np.ndarray, first: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingle hashes labelled by occurrence, and each text's first one; short texts have one shingle."""
    n = np.diff(first)
    count = np.where(n >= k, n - k + 1, np.minimum(n, 1))
    bounds = np.concatenate(([0], np.cumsum(count)))
    out = np.zeros(bounds[-1], U64)
    long = n >= k
    grams = gram_hashes(words, k, 7)
    out[ragged(bounds[:-1][long], count[long])] = grams[ragged(first[:-1][long], count[long])]
    for i in np.flatnonzero((n > 0) & ~long):
        out[bounds[i]] = gram_hashes(words[first[i] : first[i + 1]], int(n[i]), 7)[0]
    row = np.repeat(np.arange(len(n)), count)
    order = np.lexsort((out, row))
    g, r = out[order], row[order]
    fresh = np.ones(len(g), bool)
    fresh[1:] = (g[1:] != g[:-1]) | (r[1:] != r[:-1])
    at = np.arange(len(g))
    nth = at - np.maximum.accumulate(np.where(fresh, at, 0))
    label = np.zeros(len(g), U64)
    label[order] = nth.astype(U64)
    return splitmix(out + label * U64(0xA24BAED4963EE407)), bounds


def sketches(words: np.ndarray, first: np.ndarray, k: int = SHINGLE, bands: int = BANDS) -> tuple[np.ndarray, np.ndarray]:
    """Texts that have words, and their band keys (texts x bands)."""
    with np.errstate(over="ignore"):
        g, bounds = labelled_shingles(words, first, k)
        some = np.flatnonzero(np.diff(bounds))
        at = bounds[:-1][some]
        keys = np.zeros((len(some), bands), U64)
        if not len(some):
            return some, keys
        sizes = np.diff(bounds)[some]
        place = (np.arange(len(g)) - np.repeat(at, sizes)).astype(U64)
        factors = splitmix(np.arange(1, bands + 1, dtype=U64) * U64(0x9E3779B97F4A7C15)) | U64(1)
        for b in range(bands):
            v = ((g * factors[b]) & ~_PLACE) | place
            one = np.minimum.reduceat(v, at)
            v[at + (one & _PLACE).astype(np.int64)] = _TOP
            two = np.minimum.reduceat(v, at)
            swap = (two & _PLACE) < (one & _PLACE)
            h1, h2 = one >> _PLACE_BITS, two >> _PLACE_BITS
            a, c = np.where(swap, h2, h1), np.where(swap, h1, h2)
            keys[:, b] = splitmix(splitmix(a + U64(b + 1)) * U64(0x9E3779B97F4A7C15) + c)
        return some, keys


def bag(words: np.ndarray) -> bytes:
    """Words per bucket, one byte each; larger counts stay at 255, which keeps :func:`may_link` exact."""
    width = next(w for most, w in BAG_WIDTHS if len(words) <= most)
    return np.minimum(np.bincount(((words >> U64(32)) & U64(width - 1)).astype(np.int64), minlength=width), 255).astype(np.uint8).tobytes()


def may_link(n1: np.ndarray, bags1: list[bytes], n2: np.ndarray, bags2: list[bytes], similarity: float) -> np.ndarray:
    """Whether lengths and bags of words allow the similarity, pair by pair; never false for a link.

    An edit changes at most one word on each side, so words without a partner bound the edits from below.
    """
    n1, n2 = np.asarray(n1, np.int64), np.asarray(n2, np.int64)
    longer = np.maximum(n1, n2)
    most = ((1 - similarity) * longer + 1e-9).astype(np.int64)
    near = longer - np.minimum(n1, n2) <= most
    shapes: dict[tuple[int, int], list[int]] = {}
    for i in np.flatnonzero(near).tolist():
        shapes.setdefault((len(bags1[i]), len(bags2[i])), []).append(i)
    for (w1, w2), every in shapes.items():
        width = min(w1, w2)
        for at in range(0, len(every), 1024):
            some = np.array(every[at : at + 1024])
            a = np.frombuffer(b"".join(bags1[i] for i in some), np.uint8).reshape(len(some), w1 // width, width).sum(1, dtype=np.int32)
            b = np.frombuffer(b"".join(bags2[i] for i in some), np.uint8).reshape(len(some), w2 // width, width).sum(1, dtype=np.int32)
            apart = np.abs(np.minimum(a, 255) - np.minimum(b, 255)).sum(1)
            near[some] = 2 * longer[some] - (n1[some] + n2[some] - apart) <= 2 * most[some]
    return near


def sketch_table(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint, band keys and bag of words of every text."""
    ship_code(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                words, first = words_of(part.column("text"))
                some, keys = sketches(words, first)
                key_lists: list = [None] * part.num_rows
                bags: list = [None] * part.num_rows
                signed = keys.view(np.int64)
                for i, s in enumerate(some.tolist()):
                    key_lists[s] = signed[i]
                    bags[s] = bag(words[first[s] : first[s + 1]])
                yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), pa.array(fingerprints(words, first), pa.binary()), pa.array(np.diff(first), pa.int32()), pa.array(key_lists, pa.list_(pa.int64())), pa.array(bags, pa.binary())], ["doc_id", "fp", "n_words", "keys", "bag"])

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(worker_task("neardup", run), "doc_id bigint, fp binary, n_words int, keys array<bigint>, bag binary")


def agreeing(edges: DataFrame, sketch: DataFrame, similarity: float) -> DataFrame:
    """``edges`` (p, fp) with ``near``: lengths and bags of words allow the similarity."""
    nodes = sketch.select("fp", "n_words", "bag")
    one = edges.join(nodes.select("fp", F.col("n_words").alias("n1"), F.col("bag").alias("b1")), "fp")
    one = one.join(nodes.select(F.col("fp").alias("p"), F.col("n_words").alias("n2"), F.col("bag").alias("b2")), "p")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n1, n2 = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("n1", "n2"))
            near = may_link(n1, batch.column("b1").to_pylist(), n2, batch.column("b2").to_pylist(), similarity)
            yield pa.RecordBatch.from_arrays([batch.column("p"), batch.column("fp"), pa.array(near)], ["p", "fp", "near"])

    return one.mapInArrow(worker_task("neardup", run), "p binary, fp binary, near boolean")


def compared(members: DataFrame, nodes: DataFrame, similarity: float) -> DataFrame:
    """Distinct pairs (p, fp) of one key and different roots that lengths and bags of words allow."""
    sizes = members.groupBy("key").agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("blocks"))
    # a pair is given in the group of the least key that both have, so each node carries its open keys (at most one a band)
    open_keys = members.groupBy("fp").agg(F.collect_set("key").alias("keys"))
    described = members.join(nodes.select("fp", "n_words", "bag").join(open_keys, "fp"), "fp")
    placed = described.join(sizes, "key").withColumn("b", F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int"))
    placed = placed.select("key", "fp", "root", "n_words", "bag", "keys", "b", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("o"))
    placed = placed.select("key", F.least("b", "o").alias("i"), F.greatest("b", "o").alias("j"), "b", "fp", "root", "n_words", "bag", "keys")

    def pairs(part: pa.Table) -> Iterator[pa.RecordBatch]:
        roots = part.column("root").combine_chunks().dictionary_encode().indices.to_numpy()
        n = part.column("n_words").to_numpy().astype(np.int64)
        b, i, j = (part.column(c).to_numpy() for c in ("b", "i", "j"))
        fps, bags = part.column("fp").to_pylist(), part.column("bag").to_pylist()
        keys, key = [frozenset(k) for k in part.column("keys").to_pylist()], part.column("key")[0].as_py()
        rows = np.arange(len(n))
        one, two = (rows, rows) if i[0] == j[0] else (np.flatnonzero(b == i), np.flatnonzero(b == j))
        for at in range(0, len(one), 64):
            x, y = (v.ravel() for v in np.meshgrid(one[at : at + 64], two, indexing="ij"))
            some = roots[x] != roots[y]
            if i[0] == j[0]:
                some &= x < y
            x, y = x[some], y[some]
            near = may_link(n[x], [bags[k] for k in x.tolist()], n[y], [bags[k] for k in y.tolist()], similarity)
            ends = [(u, v) for u, v in zip(x[near].tolist(), y[near].tolist()) if min(keys[u] & keys[v]) == key]
            if ends:
                x, y = zip(*ends)
                yield pa.RecordBatch.from_arrays([pa.array([min(fps[u], fps[v]) for u, v in zip(x, y)], pa.binary()), pa.array([max(fps[u], fps[v]) for u, v in zip(x, y)], pa.binary())], ["p", "fp"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None
        for batch in batches:
            table = pa.Table.from_batches([batch])
            held = table if held is None else pa.concat_tables([held, table])
            changed = np.zeros(max(len(held) - 1, 0), bool)
            for c in ("key", "i", "j"):
                v = held.column(c).to_numpy()
                changed |= v[1:] != v[:-1]
            bounds = [0, *(np.flatnonzero(changed) + 1).tolist()]
            for a, z in zip(bounds, bounds[1:]):
                yield from pairs(held.slice(a, z - a))
            held = held.slice(bounds[-1])
        if held is not None and len(held):
            yield from pairs(held)

    dealt = placed.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j")
    return dealt.mapInArrow(worker_task("neardup", run), "p binary, fp binary").distinct()


def apart(pairs: DataFrame, roots: DataFrame) -> DataFrame:
    """The pairs (p, fp) whose nodes are in different components."""
    for c in ("p", "fp"):
        pairs = pairs.join(roots.select(F.col("node").alias(c), F.col("root").alias(f"{c}_root")), c, "left")
    return pairs.where(F.coalesce("p_root", "p") != F.coalesce("fp_root", "fp")).select("p", "fp")


def classes(docs: DataFrame, sketch: DataFrame, similarity: float) -> DataFrame:
    """(node, root) of the classes that links of pairs with a common key make; pairs in one component already are not aligned."""
    nodes = written(sketch.where("fp is not null").groupBy("fp").agg(F.first("n_words").alias("n_words"), F.first("keys").alias("keys"), F.first("bag").alias("bag")), "nodes")
    rows = nodes.select("fp", "n_words", F.explode("keys").alias("key"))
    # nodes are distinct texts, so a key of two rows is shared; one exchange by key counts and keeps
    shared = rows.withColumn("_n", F.count(F.lit(1)).over(Window.partitionBy("key"))).where("_n > 1")
    members = written(shared.select("key", "fp", "n_words", F.col("fp").alias("root"), F.lit(False).alias("done")), "members")
    made, tried, roots = [nodes], None, None
    for level in range(PIVOTS):
        pivots = written(members.where("not done").groupBy("key").agg(F.min(F.struct("fp", "root", "n_words")).alias("p")).select("key", F.col("p.fp").alias("p"), F.col("p.root").alias("p_root"), F.col("p.n_words").alias("p_words")), f"pivots-{level}")
        longer = F.greatest("n_words", "p_words")
        edges = members.join(pivots, "key").where("root <> p_root").where(longer - F.least("n_words", "p_words") <= (1 - similarity) * longer + 1e-9).select(F.least("p", "fp").alias("p"), F.greatest("p", "fp").alias("fp")).distinct()
        edges = written(edges if tried is None else edges.join(tried, ["p", "fp"], "left_anti"), f"edges-{level}")
        if level == 0:
            # most first pairs are links of large families: one a node joins these, and the other pairs are looked at only between components
            once = written(edges.groupBy("fp").agg(F.min("p").alias("p")).select("p", "fp"), "once")
            first = written(agreeing(once, nodes, similarity).where("near").select("p", "fp"), "first")
            roots = joined_roots(roots, verified(docs, sketch, first, similarity))
            left = written(apart(edges.join(once, ["p", "fp"], "left_anti"), roots), "left")
            tried = once
            made += [first, left]
        near = written(agreeing(left if level == 0 else edges, nodes, similarity).where("near").select("p", "fp"), f"near-{level}")
        tried = tried.union(near)
        roots = joined_roots(roots, verified(docs, sketch, near, similarity))
        named = roots.withColumnRenamed("node", "fp").withColumnRenamed("root", "now")
        heads = pivots.join(named.withColumnRenamed("fp", "p"), "p", "left").select("key", F.coalesce("now", "p").alias("head"))
        state = members.join(named, "fp", "left").withColumn("root", F.coalesce("now", "fp")).join(heads, "key", "left")
        state = written(state.select("key", "fp", "n_words", "root", (F.col("done") | F.coalesce(F.col("root") == F.col("head"), F.lit(False))).alias("done")), f"state-{level}")
        # of groups with the same nodes one is enough
        groups = state.groupBy("key").agg(F.min("root").alias("a"), F.max("root").alias("b"), F.sum(F.xxhash64("fp").cast("decimal(38,0)")).alias("one"), F.sum(F.xxhash64(F.lit(1), "fp").cast("decimal(38,0)")).alias("two"), F.count(F.lit(1)).alias("n"))
        groups = groups.where("a < b").groupBy("one", "two", "n").agg(F.min("key").alias("key")).select("key")
        made += [members, pivots, edges, near, state]
        members = written(state.join(groups, "key", "left_semi"), f"open-{level}")
    rest = written(compared(members.select("key", "fp", "root"), nodes, similarity).join(tried, ["p", "fp"], "left_anti"), "compared")
    out = joined_roots(roots, verified(docs, sketch, rest, similarity))
    discard(*made, members, rest)
    return out


def within_band(a: np.ndarray, b: np.ndarray, most: int) -> bool:
    """Whether the word edit distance of a and b is at most ``most``."""
    if abs(len(a) - len(b)) > most:
        return False
    head = min(len(a), len(b))
    same = a[:head] == b[:head]
    k = head if same.all() else int(np.argmin(same))
    a, b = a[k:], b[k:]
    head = min(len(a), len(b))
    if head:
        same = a[::-1][:head] == b[::-1][:head]
        k = head if same.all() else int(np.argmin(same))
        a, b = a[: len(a) - k], b[: len(b) - k]
    if max(len(a), len(b)) <= most:
        return True
    if _least_edits(a, b) > most or any(_few_grams(a, b, most, q) for q in (2, 3)):
        return False
    if _greedy_edits(a, b, most) <= most:
        return True
    return _band_edits(a, b, most) <= most


def _least_edits(a: np.ndarray, b: np.ndarray) -> int:
    """Lower bound: words of the longer side without a partner of equal value on the other."""
    both, counts = np.unique(np.concatenate((a, b)), return_inverse=True)
    ca, cb = np.bincount(counts[: len(a)], minlength=len(both)), np.bincount(counts[len(a) :], minlength=len(both))
    return max(len(a), len(b)) - int(np.minimum(ca, cb).sum())


def _few_grams(a: np.ndarray, b: np.ndarray, most: int, q: int) -> bool:
    """Whether too few runs of ``q`` words are on both sides for ``most`` edits: an edit breaks ``q`` runs at most.

    Runs are compared by a hash, which can only make more of them equal.
    """
    need = max(len(a), len(b)) - q + 1 - q * most
    if need <= 0:
        return False
    if min(len(a), len(b)) < q:
        return True

    def grams(x: np.ndarray) -> np.ndarray:
        out = x[: len(x) - q + 1].astype(U64)
        for k in range(1, q):
            out = out * U64(0x9E3779B97F4A7C15) + x[k : len(x) - q + 1 + k]
        return out

    with np.errstate(over="ignore"):
        ga, gb = grams(a), grams(b)
    both, code = np.unique(np.concatenate((ga, gb)), return_inverse=True)
    ca, cb = np.bincount(code[: len(ga)], minlength=len(both)), np.bincount(code[len(ga) :], minlength=len(both))
    return int(np.minimum(ca, cb).sum()) < need


def _greedy_edits(a: np.ndarray, b: np.ndarray, most: int, reach: int = 24) -> int:
    """Upper bound: walk both sides, and at a difference go on at the nearest three equal words."""
    x, y = a.tolist(), b.tolist()
    i = j = edits = 0
    n, m = len(x), len(y)
    while i < n and j < m:
        if x[i] == y[j]:
            i += 1
            j += 1
            continue
        places: dict[tuple, int] = {}
        for v in range(min(reach, m - j)):
            places.setdefault(tuple(y[j + v : j + v + 3]), v)
        best = None
        for u in range(min(reach, n - i)):
            if best is not None and u >= best[0]:
                break
            v = places.get(tuple(x[i + u : i + u + 3]))
            if v is not None and (best is None or max(u, v) < best[0]):
                best = (max(u, v), u, v)
        if best is None:
            return edits + max(n - i, m - j)
        edits += best[0]
        if edits > most:
            return edits
        i, j = i + best[1], j + best[2]
    return edits + (n - i) + (m - j)


def _band_edits(a: np.ndarray, b: np.ndarray, most: int) -> int:
    """A number of edits up to ``most`` that suffices, found in the band of ``2 * most + 1`` diagonals; above ``most`` if there is none.

    One column of the band is one number of as many bits: the signs of its vertical differences. The
    window moves down one row with every column; the score follows the lowest diagonal, then the last row.
    """
    if len(a) < len(b):
        a, b = b, a
    rows, columns, width = len(a), len(b), 2 * most + 1
    if rows - columns > most:
        return most + 1
    if rows <= most:
        return rows
    places: dict[int, int] = {}
    for i, x in enumerate(a.tolist()):
        places[x] = places.get(x, 0) | (1 << (i + most))
    whole = (1 << width) - 1
    up, down = ((1 << (most + 1)) - 1) << most, 0
    lowest, last, score = 1 << (width - 1), 1 << (width - 2) if width > 1 else 0, most
    turn = rows - most
    limit = most + columns - turn
    for j, x in enumerate(b.tolist()):
        same = (places.get(x, 0) >> j) & whole
        flat = ((((same & up) + up) ^ up) | same | down) & whole
        right, left = down | (whole & ~(flat | up)), flat & up
        if j < turn:
            score += not flat & lowest
            if score > limit:
                return most + 1
        else:
            score += bool(right & last) - bool(left & last)
            last >>= 1
        half = flat >> 1
        up, down = left | (whole & ~(half | right)), half & right
    return score if score <= most else most + 1


def linked(a: bytes, b: bytes, similarity: float = SIMILARITY) -> bool:
    """Whether two texts, given as 32-bit word codes, have the edit similarity."""
    x, y = np.frombuffer(a, "<u4"), np.frombuffer(b, "<u4")
    return within_band(x, y, int((1 - similarity) * max(len(x), len(y)) + 1e-9))


def verified(docs: DataFrame, sketch: DataFrame, candidates: DataFrame, similarity: float) -> DataFrame:
    """The candidates that alignment confirms."""
    ends = candidates.select("fp").union(candidates.select(F.col("p").alias("fp"))).distinct()
    wanted = written(sketch.where("fp is not null").groupBy("fp").agg(F.min("doc_id").alias("doc_id")).join(ends, "fp"), "aligned-ids")

    def codes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                words, first = words_of(part.column("text"))
                raw = (words >> U64(32)).astype("<u4").tobytes()
                yield pa.RecordBatch.from_arrays([pa.array(fingerprints(words, first), pa.binary()), pa.array([raw[4 * a : 4 * b] for a, b in zip(first[:-1].tolist(), first[1:].tolist())], pa.binary())], ["fp", "words"])

    texts = docs.select("doc_id", "text").join(wanted.select("doc_id").distinct(), "doc_id", "left_semi").select("text")
    coded = written(texts.mapInArrow(worker_task("neardup", codes), "fp binary, words binary").join(wanted.select("fp"), "fp", "left_semi").dropDuplicates(["fp"]), "aligned-words")

    def align(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 128):
                part = batch.slice(at, 128)
                good = [linked(a, b, similarity) for a, b in zip(part.column("w1").to_pylist(), part.column("w2").to_pylist())]
                yield part.filter(pa.array(good, pa.bool_())).select(["p", "fp"])

    one = written(candidates.join(coded.withColumnRenamed("words", "w1"), "fp"), "aligned-one")
    # a pivot of many texts would be one task: pairs are dealt out evenly
    tasks = max(docs.sparkSession.sparkContext.defaultParallelism, min(candidates.count() // 500, 20_000))
    pairs = one.join(coded.select(F.col("fp").alias("p"), F.col("words").alias("w2")), "p").repartition(tasks, "p", "fp")
    out = written(pairs.mapInArrow(worker_task("neardup", align), "p binary, fp binary"), "links")
    discard(wanted, coded, one)
    return out


def components(links: DataFrame, a: str = "p", b: str = "fp") -> DataFrame:
    """(node, root) of every node with a link, by alternating large and small stars; root is the least node."""

    def star(edges: DataFrame, large: bool) -> DataFrame:
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))) if large else edges
        least = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
        joined = both.join(least, "u")
        if large:
            out = joined.where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        else:
            out = joined.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.where("u <> m").select("u", F.col("m").alias("v")))
        return written(out.where("u <> v").distinct(), "star")

    edges = written(links.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct(), "star")
    state = None
    while True:
        edges = star(star(edges, True), False)
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == state:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
        state = now


def joined_roots(roots: DataFrame | None, links: DataFrame) -> DataFrame:
    """``roots`` (node, root) after more links (p, fp): only the links between components are contracted."""
    if roots is None:
        return written(components(links), "roots")
    a, b = (roots.select(F.col("node").alias(c), F.col("root").alias(f"{c}_root")) for c in ("p", "fp"))
    named = links.join(a, "p", "left").join(b, "fp", "left").select(F.coalesce("p_root", "p").alias("p"), F.coalesce("fp_root", "fp").alias("fp")).where("p <> fp").distinct()
    more = written(components(named), "more-roots")
    moved = roots.join(more.select(F.col("node").alias("root"), F.col("root").alias("now")), "root", "left").select("node", F.coalesce("now", "root").alias("root"))
    fresh = more.join(roots.select("node").union(roots.select(F.col("root"))).distinct(), "node", "left_anti").select("node", "root")
    tops = roots.select(F.col("root").alias("node")).distinct().join(more, "node").select("node", "root")
    return written(moved.union(fresh).union(tops).distinct(), "roots")


def near_duplicates(docs: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """doc_id, class_id, n_words for every row of ``docs``; class_id is the least doc_id of the class."""
    sketch = written(sketch_table(docs), "sketch")
    roots = classes(docs, sketch, similarity)
    groups = sketch.where("fp is not null").groupBy("fp").agg(F.min("doc_id").alias("least"))
    named = written(groups.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp")), "named")
    least = written(named.groupBy("root").agg(F.min("least").alias("class_id")), "class-names")
    names = written(named.select("fp", "root").join(least, "root").select("fp", "class_id"), "classes")
    return sketch.select("doc_id", "fp", "n_words").join(names, "fp", "left").select("doc_id", F.coalesce("class_id", "doc_id").alias("class_id"), "n_words")


def keep_one(docs: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """The rows of ``docs`` whose doc_id names their class; of rows equal in id and text the first by its columns stays; rows without id stay.

    Only rows of a repeated id are compared; copies of one row meet in the map-side part of the aggregate.
    """
    ids = written(near_duplicates(docs, similarity).where("doc_id is not null").groupBy("doc_id").agg(F.count(F.when(F.col("doc_id") == F.col("class_id"), 1)).alias("_rows")), "ids")
    # ids that leave are fewer than those that stay; while they fit a broadcast no text moves
    sent = lambda some: F.broadcast(some) if some.count() <= SENT_IDS else some
    others = written(ids.where("_rows <> 1").select("doc_id"), "other-ids")
    kept = docs.where("doc_id is not null").join(sent(others), "doc_id", "left_anti")
    # ids of several kept rows are few or none; joined by an exchange they would move every text
    repeated = written(ids.where("_rows > 1").select("doc_id"), "repeated-ids")
    digest = F.md5(F.coalesce(F.col("text"), F.lit("")).cast("binary"))
    row = F.struct(*(F.col(f"`{c}`") for c in docs.columns))
    again = docs.join(sent(repeated), "doc_id", "left_semi").groupBy("doc_id", digest.alias("_digest")).agg(F.min_by(row, F.to_json(row)).alias("_row"))
    return kept.unionByName(again.select("_row.*")).unionByName(docs.where("doc_id is null")).select(*(f"`{c}`" for c in docs.columns))


def op3_near_duplicates(spark, sf_dir: str) -> DataFrame:
    """Class of every document."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
