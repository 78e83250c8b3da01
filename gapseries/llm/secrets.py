"""Secret scan: three fixed patterns, and random strings found by token efficiency.

A random string costs many tokens: its characters per token under a byte-level vocabulary are
few. Candidates are runs of ``[A-Za-z0-9+/_=-]`` of ``MIN_CHARS`` or more that hold a digit
and a letter; strings of the length and alphabet of known digests, UUIDs and words joined by
separators are left out before the test.

Defined results: null and empty texts have no spans; overlapping spans of different kinds are
all reported, ordered by start and then by kind; repeated rows are scanned one by one.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import ship_code
from .textbatch import KEPT, code_points, worker_task

KINDS = ("assign", "access", "hex", "random")
RANK_FILE = "byte_bpe_50k.tiktoken"
MIN_CHARS = 20
#: Strings with at most this many characters per token are taken for random.
MOST_CHARS_PER_TOKEN = 2.2

#: Fixed patterns.
ASSIGN = re.compile(rb"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ASSIGN_WORDS = (b"password", b"passwd", b"secret", b"token", b"api_key", b"apikey")
ACCESS = re.compile(rb"AKIA[A-Z0-9]+")
HEX = re.compile(rb"[0-9a-f]{24,}")
CANDIDATE = re.compile(rb"[A-Za-z0-9+/_=-]{%d,}" % MIN_CHARS)
DIGEST = re.compile(rb"(?:[0-9a-f]{32}|[0-9a-f]{40}|[0-9a-f]{56}|[0-9a-f]{64}|[0-9a-f]{96}|[0-9a-f]{128}|[0-9A-F]{32}|[0-9A-F]{40}|[0-9A-F]{64})")
UUID = re.compile(rb"[0-9a-fA-F]{8}(?:-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}")
JOINED_WORDS = re.compile(rb"(?:[A-Za-z]+|[0-9]+)(?:[+/_=-]+(?:[A-Za-z]+|[0-9]+))*[+/_=-]*")

_COUNTERS: dict = {}
KEPT["secrets"] = _COUNTERS.clear


def token_counter(rank_file: str = RANK_FILE):
    """Function from a string to its number of tokens under a public rank file."""
    if rank_file not in _COUNTERS:
        import base64

        from gapseries import _tokenizer_assets
        import tiktoken

        with open(_tokenizer_assets.path(rank_file), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        coding = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        _COUNTERS[rank_file] = lambda s: len(coding.encode_ordinary(s))
    return _COUNTERS[rank_file]


def known_identifier(s: bytes) -> bool:
    """Digests, UUIDs and plain words or numbers joined by separators."""
    return bool(DIGEST.fullmatch(s) or UUID.fullmatch(s) or JOINED_WORDS.fullmatch(s))


def base_spans(raw: bytes) -> list[tuple[int, int, int]]:
    """(start, kind, end) in bytes of the three fixed patterns."""
    out = []
    low = raw.lower()
    if any(k in low for k in ASSIGN_WORDS):
        out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(raw) if m.end(2) - m.start(2) >= 6]
    if b"AKIA" in raw:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(raw) if m.end() - m.start() >= 20]
    return out + [(m.start(), 2, m.end()) for m in HEX.finditer(raw)]


def random_spans(raw: bytes, count, most: float = MOST_CHARS_PER_TOKEN) -> list[tuple[int, int, int]]:
    """(start, kind, end) in bytes of strings with few characters per token."""
    out = []
    for m in CANDIDATE.finditer(raw):
        s = m[0]
        if not known_identifier(s) and len(s) <= most * count(s.decode()):
            out.append((m.start(), 3, m.end()))
    return out


def in_code_points(raw: bytes, spans: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """Byte spans as code point spans, sorted by start and kind."""
    at = code_points(raw, [p for a, _, b in spans for p in (a, b)]) if spans else {}
    return sorted((at[a], k, at[b]) for a, k, b in spans)


def joined(spans: list[tuple[int, int, int]]) -> str:
    """``kind:start:end`` joined by commas."""
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def find_secrets(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",), most_chars_per_token: float = MOST_CHARS_PER_TOKEN, with_redacted: bool = False) -> DataFrame:
    """Kept columns, counts of each kind, digest of the fixed patterns' spans, all spans; on request the redacted text."""
    ship_code(docs.sparkSession)
    source = docs.select(*dict.fromkeys([*keep, "text"]))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.select(*keep).schema)
    kept = list(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = token_counter()
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                counts: list[list[int]] = [[], [], [], []]
                digests, spans, clean = [], [], []
                for text in part.column("text").to_pylist():
                    raw = (text or "").encode("utf-8", "surrogatepass")
                    base = base_spans(raw)
                    more = random_spans(raw, count, most_chars_per_token)
                    for k in range(4):
                        counts[k].append(sum(s[1] == k for s in base) if k < 3 else len(more))
                    digests.append(hashlib.sha256(joined(in_code_points(raw, base)).encode()).hexdigest())
                    spans.append(joined(in_code_points(raw, base + more)))
                    if with_redacted:
                        clean.append(redacted(text, spans[-1]) if spans[-1] else text)
                arrays = [part.column(c) for c in kept] + [pa.array(c, pa.int64()) for c in counts] + [pa.array(digests, pa.string()), pa.array(spans, pa.string())] + ([pa.array(clean, pa.string())] if with_redacted else [])
                yield pa.RecordBatch.from_arrays(arrays, [*kept, "n_assign", "n_access", "n_hex", "n_random", "base_sha256", "spans"] + ["redacted"] * with_redacted)

    return source.mapInArrow(worker_task("secrets", run), f"{schema}, n_assign bigint, n_access bigint, n_hex bigint, n_random bigint, base_sha256 string, spans string" + ", redacted string" * with_redacted)


MARK = "[secret]"


def redacted(text: str, spans: str) -> str:
    """Text with its spans replaced by a mark; hexadecimal runs of digest length stay unless inside another span."""
    cuts: list[list[int]] = []
    for s in spans.split(",") if spans else ():
        kind, a, b = s.split(":")
        if kind != "hex" or not DIGEST.fullmatch(text[int(a) : int(b)].encode()):
            if cuts and int(a) <= cuts[-1][1]:
                cuts[-1][1] = max(cuts[-1][1], int(b))
            else:
                cuts.append([int(a), int(b)])
    out, at = [], 0
    for a, b in cuts:
        out += [text[at:a], MARK]
        at = b
    return "".join(out) + text[at:]


def redact(docs: DataFrame, keep: tuple[str, ...]) -> DataFrame:
    """Kept columns and the text with secrets replaced; null stays null."""
    return find_secrets(docs, keep, with_redacted=True).select(*keep, F.col("redacted").alias("text"))


def op8_secret_scan(spark, sf_dir: str) -> DataFrame:
    """Contract digest of :func:`find_secrets` over all documents."""
    return find_secrets(spark.read.parquet(f"{sf_dir}/documents.parquet")).select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_random")
