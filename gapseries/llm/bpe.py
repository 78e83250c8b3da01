"""Byte-pair encoding with a heap of merge ranks over a doubly linked symbol list.

The vocabulary file fixes the normaliser (NFC, white space to one space, lower case), the split
into pieces and the end-of-word suffix; the merges here are our own. Each new word is encoded
once: its symbols form a linked list, every adjacent pair with a rank enters a heap, and popped
entries whose symbols have changed since are skipped as stale. Decoding joins vocabulary strings by a space, as
the file names no decoder.

Defined results: null and empty texts encode to no ids and decode to the empty string; strings
of the file's special tokens inside a text become their single ids.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..runtime import ship_code
from .textbatch import KEPT, ragged, word_bounds, word_hashes, worker_task

VOCABULARY = "word_bpe_49k.json"


def vocabulary_path(name: str = VOCABULARY) -> str:
    """Place of a public vocabulary file on this machine; every executor has the package."""
    from gapseries import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    table = {b: chr(b) for b in plain}
    for k, b in enumerate(b for b in range(256) if b not in table):
        table[b] = chr(256 + k)
    return [table[b] for b in range(256)]


class Encoder:
    """Encoder and decoder of one vocabulary file."""

    def __init__(self, path: str):
        import regex
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.suffix: str = model.get("end_of_word_suffix") or ""
        self.ranks = {tuple(m if isinstance(m, list) else m.split(" ")): i for i, m in enumerate(model["merges"])}
        self.names = {i: s for s, i in self.vocab.items()}
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.names.update({i: s for s, i in self.special.items()})
        pattern = next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        pattern = pattern.replace(r"\s", r"\p{White_Space}")  # the library's engine leaves out U+001C to U+001F
        self.split: Callable[[str], list[str]] = regex.compile(pattern).findall
        self.cut_special = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.beyond = regex.compile("[\u0130\u0250-\U0010ffff]").search
        self.library = Tokenizer.from_file(path)
        self.symbol = byte_symbols()
        self.name_list = [self.names.get(i, "") for i in range(max(self.names) + 1)]
        self.decimals = list(map(str, range(len(self.name_list))))

    def normal(self, text: str) -> str:
        """Normalised text; below U+0250 all but one letter lower to one composed letter, without the library."""
        if text.isascii() or not self.beyond(text):
            return text.lower()
        return self.library.normalizer.normalize_str(text)

    def merge(self, piece: str) -> list[int]:
        """Ids of one piece."""
        symbols: list[str | None] = [self.symbol[b] for b in piece.encode("utf-8")]
        if not symbols:
            return []
        symbols[-1] += self.suffix
        n = len(symbols)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        rank = self.ranks.get
        heap = [(r, i, symbols[i], symbols[i + 1]) for i in range(n - 1) if (r := rank((symbols[i], symbols[i + 1]))) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, left, right = heapq.heappop(heap)
            j = after[i]
            if symbols[i] != left or j >= n or symbols[j] != right:
                continue  # stale: one of the two has been merged since
            symbols[i], symbols[j] = left + right, None
            after[i] = k = after[j]
            if k < n:
                before[k] = i
                if (r := rank((symbols[i], symbols[k]))) is not None:
                    heapq.heappush(heap, (r, i, symbols[i], symbols[k]))
            h = before[i]
            if h >= 0 and (r := rank((symbols[h], symbols[i]))) is not None:
                heapq.heappush(heap, (r, h, symbols[h], symbols[i]))
        return [self.vocab[s] for s in symbols if s is not None and s in self.vocab]

    def pieces(self, word: str) -> list[str]:
        """Pieces of a word without white space; letters alone, or with one mark behind, need no pattern."""
        if word.isalpha():
            return [word]
        if word[-1] in ".,;:!?" and word[:-1].isalpha():
            return [word[:-1], word[-1]]
        return self.split(word)

    def word(self, text: str) -> list[int]:
        """Ids of a word without white space."""
        return [i for p in self.pieces(text) for i in self.merge(p)]

    def ids(self, text: str | None) -> list[int]:
        """Ids of a whole text."""
        return own_words(self).encode([text])[0].tolist()

    def decode(self, ids: list[int]) -> str:
        """Text of ids: their vocabulary strings joined by a space."""
        return " ".join(map(self.name_list.__getitem__, ids))


class WordIds:
    """Ids of texts, with every new word encoded once.

    Pieces never cross white space, so ids are kept per word between ASCII white space: a table
    of ``2**SLOTS`` places, found by the word's 64-bit hash, holds where the word's ids lie in one
    array. All words of many texts are looked up by array operations; words that are not in
    their place are encoded and put there. When the array is full the table starts anew, so
    memory has a bound and a miss costs time only.
    """

    SLOTS = 21
    #: Words in the array at most.
    WORDS = 1_500_000

    def __init__(self, rules: Encoder):
        self.rules = rules
        self._clear()

    def word_ids(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words, and where each word ends among them."""
        lists = [self.rules.word(w) for w in words]
        return np.array([i for x in lists for i in x], np.uint32), np.cumsum([len(x) for x in lists])

    def _clear(self) -> None:
        self.hash_at = np.zeros(1 << self.SLOTS, np.uint64)
        self.word_at = np.full(1 << self.SLOTS, -1, np.int32)
        self.ids = np.zeros(1 << 16, np.uint16 if len(self.rules.name_list) <= 1 << 16 else np.uint32)
        self.bounds = np.zeros(1 << 14, np.int64)
        self.n = 0

    def learn(self, words: list[str], hashes: np.ndarray) -> np.ndarray:
        """Encode words, put them in their places; their numbers."""
        ids, ends = self.word_ids(words)
        base, n = int(self.bounds[self.n]), self.n
        if base + len(ids) > len(self.ids):
            self.ids = np.concatenate((self.ids, np.zeros(len(self.ids) + len(ids), self.ids.dtype)))
        if n + len(words) + 1 > len(self.bounds):
            self.bounds = np.concatenate((self.bounds, np.zeros(len(self.bounds) + len(words), np.int64)))
        self.ids[base : base + len(ids)] = ids
        self.bounds[n + 1 : n + 1 + len(words)] = base + ends
        self.n += len(words)
        numbers = np.arange(n, self.n, dtype=np.int32)
        slot = (hashes & np.uint64((1 << self.SLOTS) - 1)).astype(np.int64)
        self.hash_at[slot] = hashes
        self.word_at[slot] = numbers
        # of two new words for one place the later one holds it
        return numbers

    def _group(self, texts: list[bytes]) -> list[np.ndarray]:
        """Ids of each normalised text."""
        offsets = np.concatenate(([0], np.cumsum([len(t) for t in texts])))
        raw = b"".join(texts)
        data = np.frombuffer(raw, np.uint8)
        starts, ends, first = word_bounds(data, offsets)
        if not len(starts):
            return [np.zeros(0, np.uint32)] * len(texts)
        if self.n > self.WORDS:
            self._clear()
        hashes = word_hashes(data, starts, ends, 31)
        slot = (hashes & np.uint64((1 << self.SLOTS) - 1)).astype(np.int64)
        word = np.where(self.hash_at[slot] == hashes, self.word_at[slot], -1)
        missing = np.flatnonzero(word < 0)
        if len(missing):
            new, at, which = np.unique(hashes[missing], return_index=True, return_inverse=True)
            at = missing[at]
            found = self.learn([raw[a:b].decode("utf-8", "surrogatepass") for a, b in zip(starts[at].tolist(), ends[at].tolist())], new)
            word[missing] = found[which]
        begin = self.bounds[word]
        size = self.bounds[word.astype(np.int64) + 1] - begin
        total = np.concatenate(([0], np.cumsum(size)))[first]
        ids = self.ids[ragged(begin, size)].astype(np.uint32)
        return [ids[a:b] for a, b in zip(total[:-1].tolist(), total[1:].tolist())]

    def encode(self, texts: list[str | None], most: int = 1_000_000) -> list[np.ndarray]:
        """Ids of each text; about ``most`` bytes go together."""
        r = self.rules
        parts: list[tuple[int, bytes | int]] = []  # text, and normalised part or special id
        for k, text in enumerate(texts):
            if text and r.cut_special and "<|" in text:
                parts += [(k, r.special[x] if odd % 2 else r.normal(x).encode("utf-8", "surrogatepass")) for odd, x in enumerate(r.cut_special.split(text)) if x]
            elif text:
                parts.append((k, r.normal(text).encode("utf-8", "surrogatepass")))
        out: list[list[np.ndarray]] = [[] for _ in texts]
        group: list[tuple[int, bytes]] = []
        size = 0

        def flush() -> None:
            for (k, _), ids in zip(group, self._group([x for _, x in group])):
                out[k].append(ids)
            group.clear()

        for k, x in parts:
            if isinstance(x, int):
                flush()
                size = 0
                out[k].append(np.array([x], np.uint32))
                continue
            group.append((k, x))
            size += len(x)
            if size >= most:
                flush()
                size = 0
        flush()
        none = np.zeros(0, np.uint32)
        return [x[0] if len(x) == 1 else np.concatenate(x) if x else none for x in out]


_ENCODERS: dict[str, Encoder] = {}
KEPT["bpe"] = lambda: (_ENCODERS.clear(), _OWN.clear())


def encoder(path: str) -> Encoder:
    """The encoder of this process for a vocabulary file."""
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


_OWN: dict[int, WordIds] = {}


def own_words(rules: Encoder) -> WordIds:
    """The word table of this process for an encoder."""
    if id(rules) not in _OWN:
        _OWN.clear()
        _OWN[id(rules)] = WordIds(rules)
    return _OWN[id(rules)]


def encode_decode(docs: DataFrame, vocabulary: str = VOCABULARY, keep: tuple[str, ...] = ("doc_id",), with_ids: bool = False) -> DataFrame:
    """Kept columns, ``n_tokens``, ``ids_text``-digest and decoded digest of every text; optionally the ids."""
    ship_code(docs.sparkSession)
    source = docs.select(*dict.fromkeys([*keep, "text"]))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.select(*keep).schema)
    kept = list(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(vocabulary_path(vocabulary))
        words = own_words(enc)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                n, ids_sha, text_sha, ids = [], [], [], []
                for found in words.encode(part.column("text").to_pylist()):
                    numbers = found.tolist()
                    n.append(len(numbers))
                    ids_sha.append(hashlib.sha256(" ".join(map(enc.decimals.__getitem__, numbers)).encode()).hexdigest())
                    text_sha.append(hashlib.sha256(enc.decode(numbers).encode()).hexdigest())
                    if with_ids:
                        ids.append(found.astype(np.int32))
                arrays = [part.column(c) for c in kept] + [pa.array(n, pa.int64()), pa.array(ids_sha), pa.array(text_sha)] + ([pa.array(ids, pa.list_(pa.int32()))] if with_ids else [])
                yield pa.RecordBatch.from_arrays(arrays, [*kept, "n_tokens", "ids_sha256", "decoded_sha256"] + ["ids"] * with_ids)

    return source.mapInArrow(worker_task("bpe", run), f"{schema}, n_tokens bigint, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids)


def op9_bpe(spark, sf_dir: str) -> DataFrame:
    """Contract digest: every document encoded and decoded."""
    return encode_decode(spark.read.parquet(f"{sf_dir}/documents.parquet"))
