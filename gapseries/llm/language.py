"""Language identification by cross-parsing entropy.

For each language a suffix automaton holds a bounded sample of labelled text. A text is parsed
into phrases, each the longest match in a language's sample; the fewer phrases per character,
weighted by the bits that name a place in the sample, the closer the language. The parse
restarts every ``BLOCK`` characters, for all languages alike, so that many stretches are parsed
in step with array operations; every character of every text takes part.

The sample (the only bounded input, documented here): documents chosen by a hash of doc_id at a
rate that makes about ``SAMPLE_DOCS`` per language, of each a stretch of ``SAMPLE_DOC_CHARS``
characters at most that starts at a hashed place, cut at ``SAMPLE_CHARS`` characters per language.
The ``LETTERS`` commonest letters have a symbol each; any other letter is spelled by the ``DIGITS``
hexadecimal digits of its code point, so no two letters are taken for one.

Defined results: null text, text without a letter, or no labelled sample gives ``und`` with
score 0; with one learned language the score is 1; ties go to the language first by name. The
score is the share by which the runner-up needs more phrase bits than the winner, from 0 to 1.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..runtime import ship_code
from .textbatch import KEPT, slices, utf8, worker_task

SAMPLE_DOCS = 400
SAMPLE_DOC_CHARS = 8_000
SAMPLE_CHARS = 32_000
BLOCK = 256
#: Letters with a symbol of their own, and the digits that spell the others.
LETTERS = 46
DIGITS = 6
_SPELLED = 255
FOLDS = 3
HELD_OUT = 1
UNKNOWN = "und"


def fold(doc_id: Column) -> Column:
    """Fold of a document: crc32 of its id as text, modulo ``FOLDS``; a null id counts as empty text."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(FOLDS))


def training_sample(docs: DataFrame) -> dict[str, str]:
    """A bounded sample of labelled text per language, from documents outside the held-out fold."""
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (fold(F.col("doc_id")) != HELD_OUT))
    counts = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not counts:
        return {}
    draw = F.pmod(F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(17)), F.lit(1 << 30))
    limit = F.lit(0).cast("bigint")
    for lang, n in counts.items():
        limit = F.when(F.col("lang") == lang, F.lit(min(1 << 30, SAMPLE_DOCS * (1 << 30) // n))).otherwise(limit)
    room = F.greatest(F.length("text") - SAMPLE_DOC_CHARS, F.lit(0)) + 1
    stretch = F.substring("text", F.pmod(draw, room) + 1, F.lit(SAMPLE_DOC_CHARS))
    picked = rows.where(draw < limit).select("lang", draw.alias("draw"), "doc_id", stretch.alias("text")).collect()
    out: dict[str, list[str]] = {}
    for r in sorted(picked, key=lambda r: (r["draw"], r["text"])):
        have = out.setdefault(r["lang"], [])
        if sum(map(len, have)) < SAMPLE_CHARS:
            have.append(r["text"])
    return {k: "\n".join(v)[:SAMPLE_CHARS] for k, v in sorted(out.items()) if any(c.isalpha() for t in v for c in t)}


def letter_table(sample: dict[str, str]) -> np.ndarray:
    """Symbol of each code point: 0 for non-letters, 1.. for the commonest letters, ``_SPELLED`` for the others."""
    counts: dict[str, int] = {}
    for text in sample.values():
        for c in text:
            if c.isalpha():
                c = c.lower()[0]
                counts[c] = counts.get(c, 0) + 1
    common = {c: i + 1 for i, c in enumerate(sorted(counts, key=lambda c: (-counts[c], c))[:LETTERS])}
    table = np.zeros(0x110000, np.uint8)
    for cp in range(0x110000):
        c = chr(cp)
        if c.isalpha():
            table[cp] = common.get(c.lower()[0], _SPELLED)
    return table


def spelled(symbols: np.ndarray, cps: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbols with each spelled letter replaced by its digits, and the number of symbols of each code point."""
    rare = symbols == _SPELLED
    n = np.where(rare, DIGITS, 1)
    if not rare.any():
        return symbols.astype(np.int32), n
    out = np.repeat(symbols, n).astype(np.int32)
    at = (np.cumsum(n) - n)[rare]
    for k in range(DIGITS):
        out[at + k] = LETTERS + 1 + ((cps[rare] >> np.uint32(4 * (DIGITS - 1 - k))) & np.uint32(15)).astype(np.int32)
    return out, n


def symbols_of(text: str, table: np.ndarray) -> np.ndarray:
    """Symbols of a text, runs of non-letters as one 0."""
    cps = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    s = table[cps]
    keep = (s != 0) | np.concatenate(([True], s[:-1] != 0))
    return spelled(s[keep], cps[keep])[0]


def suffix_automaton(symbols: list[int], width: int) -> np.ndarray:
    """Transition table (states x width) of the automaton of all substrings; -1 where none. State 0 is the root."""
    step: list[dict[int, int]] = [{}]
    link, length = [-1], [0]
    last = 0
    for c in symbols:
        new = len(step)
        step.append({})
        length.append(length[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and c not in step[p]:
            step[p][c] = new
            p = link[p]
        if p >= 0:
            q = step[p][c]
            if length[q] == length[p] + 1:
                link[new] = q
            else:
                copy = len(step)
                step.append(dict(step[q]))
                length.append(length[p] + 1)
                link.append(link[q])
                while p >= 0 and step[p].get(c) == q:
                    step[p][c] = copy
                    p = link[p]
                link[q] = link[new] = copy
        last = new
    out = np.full((len(step), width), -1, np.int32)
    for state, moves in enumerate(step):
        for c, to in moves.items():
            out[state, c] = to
    return out


class Parser:
    """Parses texts against the samples of all languages at once."""

    def __init__(self, sample: dict[str, str]):
        self.langs = sorted(sample)
        self.table = letter_table(sample)
        self.lower = np.arange(0x110000, dtype=np.uint32)
        for cp in np.flatnonzero(self.table == _SPELLED).tolist():
            self.lower[cp] = ord(chr(cp).lower()[0])
        self.width = LETTERS + 17
        moves, roots, bits, base = [], [], [], 0
        for lang in self.langs:
            s = symbols_of(sample[lang], self.table)
            t = suffix_automaton(s.tolist(), self.width)
            t = np.where(t < 0, -1, (t + base) * self.width).astype(np.int32)
            base += len(t)
            moves.append(t)
            roots.append(np.where(t[0] < 0, (base - len(t)) * self.width, t[0]))
            bits.append(math.log2(max(2, len(s))))
        self.moves = np.concatenate([t.ravel() for t in moves]) if moves else np.zeros(0, np.int32)
        self.root = np.array(roots, np.int32)
        starts = np.cumsum([0] + [len(t) for t in moves])[:-1]
        self.start = (starts * self.width).astype(np.int32)
        self.bits = np.array(bits)

    def phrases(self, symbols: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Phrases needed by each language (rows) for each text (columns); ``first`` has the texts' bounds."""
        sizes = np.diff(first)
        n_blocks = -(-sizes // BLOCK)
        text = np.repeat(np.arange(len(sizes)), n_blocks)
        nth = np.arange(len(text)) - np.repeat(np.cumsum(n_blocks) - n_blocks, n_blocks)
        at = first[:-1][text] + nth * BLOCK
        length = np.minimum(BLOCK, first[1:][text] - at)
        order = np.argsort(-length, kind="stable")
        at, length, text = at[order], length[order], text[order]
        active = np.searchsorted(-length, -np.arange(BLOCK), "left")
        state = np.repeat(self.start[:, None], len(at), 1)
        count = np.ones((len(self.langs), len(at)), np.int32)
        for t in range(int(length[0]) if len(length) else 0):
            n = int(active[t])
            c = symbols[at[:n] + t]
            to = self.moves[state[:, :n] + c]
            dead = to < 0
            count[:, :n] += dead
            state[:, :n] = np.where(dead, self.root[:, c], to)
        out = np.zeros((len(self.langs), len(sizes)), np.int64)
        for k in range(len(self.langs)):
            out[k] = np.bincount(text, count[k], len(sizes))
        return out

    def predict(self, column: pa.Array) -> tuple[list[str], list[float]]:
        """Language and score of each text."""
        data, offsets = utf8(column)
        cps = np.frombuffer(data.tobytes().decode("utf-8", "surrogatepass").encode("utf-32-le", "surrogatepass"), np.uint32)
        lead = np.concatenate(([0], np.cumsum((data & 0xC0) != 0x80)))
        bounds = lead[offsets]
        s = self.table[cps]
        keep = s != 0
        letters = np.diff(np.concatenate(([0], np.cumsum(keep)))[bounds])
        edge = np.zeros(len(s) + 1, bool)
        edge[bounds] = True
        keep[1:] |= s[:-1] != 0
        keep |= edge[:-1]
        if not self.langs:
            return [UNKNOWN] * len(letters), [0.0] * len(letters)
        symbols, sizes = spelled(s[keep], self.lower[cps[keep]])
        first = np.concatenate(([0], np.cumsum(sizes)))[np.concatenate(([0], np.cumsum(keep)))[bounds]]
        cost = self.phrases(symbols, first) * self.bits[:, None]
        order = np.argsort(cost, axis=0, kind="stable")
        best = np.take_along_axis(cost, order[:1], 0)[0]
        if len(self.langs) > 1:
            second = np.take_along_axis(cost, order[1:2], 0)[0]
            score = np.where(second > 0, 1 - best / np.maximum(second, 1e-9), 0.0)
        else:
            score = np.ones(len(best))
        known = letters > 0
        return [self.langs[order[0, i]] if known[i] else UNKNOWN for i in range(len(best))], np.where(known, np.clip(score, 0, 1), 0.0).tolist()


_PARSERS: dict[tuple, Parser] = {}
KEPT["language"] = _PARSERS.clear


def parser(sample: dict[str, str]) -> Parser:
    """The parser of this process for a sample."""
    key = tuple(sample.items())
    if key not in _PARSERS:
        _PARSERS.clear()
        _PARSERS[key] = Parser(sample)
    return _PARSERS[key]


def identify(docs: DataFrame, sample: dict[str, str], keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Kept columns, ``lang_pred`` and ``score`` of every text."""
    ship_code(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(sample)
    source = docs.select(*dict.fromkeys([*keep, "text"]))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.select(*keep).schema)
    kept = list(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        judge = parser(shared.value)
        for batch in batches:
            for part in slices(batch, "text"):
                langs, scores = judge.predict(part.column("text"))
                yield pa.RecordBatch.from_arrays([part.column(c) for c in kept] + [pa.array(langs, pa.string()), pa.array(scores, pa.float64())], [*kept, "lang_pred", "score"])

    return source.mapInArrow(worker_task("language", run), f"{schema}, lang_pred string, score double")


def op2_language(spark, sf_dir: str) -> DataFrame:
    """Contract digest: learn outside the held-out fold, predict every document."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    found = identify(docs.select("doc_id", "text"), training_sample(docs))
    return found.select("doc_id", (fold(F.col("doc_id")) == HELD_OUT).alias("held_out"), "lang_pred", "score")
