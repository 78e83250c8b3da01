"""Line-first quality rules: judge every line, drop failing lines, then judge what is left.

A line fails if its share of symbol characters, of words in capitals, of words that end in a
doubled mark, or of separator words is too high, if it is a navigation list, with separators, of
site words, or over a run of short lines without end mark, or if it is a boilerplate sentence
(licence, cookie, copyright and subscription notices). A document is rejected if its base rules
fail, if nothing is left, or if the failing lines hold more than ``MOST_LOST`` of its word
characters; a document's first licence line is dropped but counts on neither side of that share.

Defined results: null and empty texts have no words and fail the base rules; a line without
words is dropped without loss; repeated rows are judged one by one.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..runtime import ship_code
from .textbatch import gram_hashes, slices, utf8, word_bounds, word_hashes, worker_task

MIN_WORDS = 10
MOST_REPEATED_PERCENT = 20
GRAM = 5
#: Share of word characters on failing lines beyond which a document is rejected.
MOST_LOST = 0.3

SYMBOLS = np.zeros(256, bool)
SYMBOLS[list(b"#*$%&|<>")] = True

#: Fixed: phrases of lines that carry no content.
BOILERPLATE = re.compile(r"licensed? under|all rights reserved|copyright \d|\(c\) \d|cookie|privacy policy|terms of (?:use|service)|subscribe|sign up|log ?in|click here|read more|share this|lorem ipsum|javascript|skip to content|newsletter", re.I)
#: Of boilerplate, what a clean document may carry once.
LICENCE = re.compile(r"licensed? under|all rights reserved|copyright \d|\(c\) \d", re.I)
SITE_WORDS = frozenset("home about us contact news blog shop store cart account login register faq help support sitemap products services search careers jobs press team events gallery archive forum menu privacy terms".split())
#: Lines of a run of short lines, and words of such a line.
SHORT_RUN = 3
SHORT_WORDS = 3
END_MARKS = tuple(".!?:;,\"'”’)…。！？")
MARKED = re.compile(r"(?:[!?#*$%&]{2,}|[|<>{}]+)$")
LETTER = re.compile(r"[^\W\d_]")


def line_fails(line: str) -> str | None:
    """Name of the first rule that a line fails, or None."""
    words = line.split()
    if not words:
        return "blank"
    n = len(words)
    chars = sum(map(len, words))
    if sum(line.count(c) for c in "#*$%&|<>{}") > 0.1 * chars:
        return "symbols"
    if n >= 4 and sum(bool(MARKED.search(w)) for w in words) > 0.3 * n:
        return "punctuation"
    if not LETTER.search(line):
        return "no_letters"
    if n >= 4 and sum(w.isupper() and len(w) > 1 for w in words) > 0.5 * n:
        return "capitals"
    if n >= 3 and sum(w in ("|", "»", ">", "/", "·", "•", "-") for w in words) >= 0.25 * n:
        return "navigation"
    if n >= 3 and sum(w.lower() in SITE_WORDS for w in words) >= 0.75 * n:
        return "navigation"
    if n <= 30 and BOILERPLATE.search(line):
        return "boilerplate"
    return None


def line_rules(lines: list[str]) -> list[str | None]:
    """Rule that each line fails; runs of short lines without end mark are navigation, blank lines do not end a run."""
    rules = [line_fails(line) for line in lines]
    run: list[int] = []
    for i in range(len(lines) + 1):
        if i < len(lines):
            if rules[i] == "blank":
                continue
            if len(lines[i].split(None, SHORT_WORDS)) <= SHORT_WORDS and not lines[i].rstrip().endswith(END_MARKS):
                run.append(i)
                continue
        if len(run) >= SHORT_RUN:
            for k in run:
                rules[k] = rules[k] or "navigation"
        run.clear()
    return rules


def clean_lines(text: str | None) -> tuple[str, int, int, int]:
    """Text of the lines that pass, lines dropped, their word characters, all word characters, both without the first licence line."""
    kept, dropped, lost, total = [], 0, 0, 0
    lines = (text or "").split("\n")
    licence = False
    for line, rule in zip(lines, line_rules(lines)):
        size = sum(map(len, line.split()))
        if rule == "boilerplate" and not licence and LICENCE.search(line):
            licence, size = True, 0
        total += size
        if rule:
            dropped += 1
            lost += size
        else:
            kept.append(line)
    return "\n".join(kept), dropped, lost, total


def repeat_words(words: np.ndarray, first: np.ndarray) -> np.ndarray:
    """For each row, the words inside ``GRAM``-word windows that occur twice or more in the row."""
    n_rows = len(first) - 1
    out = np.zeros(n_rows, np.int64)
    if len(words) < GRAM:
        return out
    row = np.repeat(np.arange(n_rows), np.diff(first))
    grams = gram_hashes(words, GRAM, 3)
    at = np.flatnonzero(row[: len(grams)] == row[GRAM - 1 :])
    g = grams[at]
    order = np.lexsort((g, row[at]))
    r, s = row[at][order], g[order]
    same = (r[1:] == r[:-1]) & (s[1:] == s[:-1])
    twice = np.zeros(len(at), bool)
    twice[1:] |= same
    twice[:-1] |= same
    cover = np.zeros(len(words) + 1, np.int64)
    starts = at[order[twice]]
    np.add.at(cover, starts, 1)
    np.add.at(cover, starts + GRAM, -1)
    covered = np.cumsum(cover[:-1]) > 0
    total = np.concatenate(([0], np.cumsum(covered)))
    return total[first[1:]] - total[first[:-1]]


def repeated_lines(text: str | None) -> int:
    """Lines with a word that equal an earlier line."""
    if not text or "\n" not in text:
        return 0
    lines = [x for x in text.split("\n") if x.strip(" \t\r\x0b\x0c")]
    return len(lines) - len(set(lines))


def judge(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",), most_lost: float = MOST_LOST, with_text: bool = False) -> DataFrame:
    """Kept columns, base counts, ``base_failed``, ``kept``, lost share and, on request, the cleaned text."""
    ship_code(docs.sparkSession)
    source = docs.select(*dict.fromkeys([*keep, "text"]))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.select(*keep).schema)
    held = list(keep)
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_lines_dropped", "lost_share"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text"):
                data, offsets = utf8(part.column("text"))
                starts, ends, first = word_bounds(data, offsets)
                words = word_hashes(data, starts, ends)
                count = lambda mask: np.diff(np.concatenate(([0], np.cumsum(mask)))[offsets])  # noqa: E731, B023
                space = (data == 32) | ((data >= 9) & (data <= 13))
                n = np.diff(first)
                chars, symbols = count(((data & 0xC0) != 0x80) & ~space), count(SYMBOLS[data])
                repeats = repeat_words(words, first)
                failed = (n < MIN_WORDS) | (100 * repeats > MOST_REPEATED_PERCENT * n)
                dup, dropped, share, texts = [], [], [], []
                for text in part.column("text").to_pylist():
                    dup.append(repeated_lines(text))
                    clean, gone, lost, total = clean_lines(text)
                    dropped.append(gone)
                    share.append(round(lost / total, 6) if total else 1.0)
                    if with_text:
                        texts.append(clean)
                good = ~failed & (np.array(share) <= most_lost)
                arrays = [part.column(c) for c in held] + [pa.array(x, pa.int64()) for x in (n, chars, symbols, dup, repeats)] + [pa.array(failed), pa.array(good), pa.array(dropped, pa.int64()), pa.array(share, pa.float64())] + ([pa.array(texts, pa.string())] if with_text else [])
                yield pa.RecordBatch.from_arrays(arrays, held + names + ["clean_text"] * with_text)

    return source.mapInArrow(worker_task("quality", run), f"{schema}, n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, base_failed boolean, kept boolean, n_lines_dropped bigint, lost_share double" + ", clean_text string" * with_text)


def op4_quality(spark, sf_dir: str) -> DataFrame:
    """Contract digest of :func:`judge` over all documents."""
    return judge(spark.read.parquet(f"{sf_dir}/documents.parquet"))
