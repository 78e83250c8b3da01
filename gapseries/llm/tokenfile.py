"""Token ids in binary files of patched frame-of-reference blocks.

A file holds the ids of a range of documents, in doc_id order. Ids are cut into blocks of
``BLOCK``; a block stores its minimum, the bit width that fits ``PERCENTILE`` per cent of the
differences, the differences packed at that width, and a list of exceptions (place and full
difference) for the rest. The footer indexes block starts and documents, so a reader finds any
document with one seek.

    magic | blocks | document table | block starts | footer length and counts | magic
    block: minimum u32, width u8, exceptions u16, ids u16, packed bits, places u16, differences u32
    document table: null flags, ids i64, starts i64 within the file, lengths i64

Files are written by the tasks of a range-partitioned, sorted stage into the shared folder under
names that hold the task attempt; only attempts that succeed are listed in the manifest, so a
lost executor leaves unlisted files at most.

Defined results: null and empty texts hold the end id alone; rows with a null id come first;
rows with equal ids follow the order of their texts; an empty table gives no file.
"""

from __future__ import annotations

import io
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import fresh_path, ship_code, written
from .bpe import VOCABULARY, WordIds, encoder, vocabulary_path
from .textbatch import KEPT, worker_task

MAGIC = b"PFORTOK1"
BLOCK = 1024
PERCENTILE = 99
END_ID = 1
_HEAD = struct.Struct("<IBHH")


def pack_block(ids: np.ndarray, percentile: int = PERCENTILE) -> bytes:
    """One block of ids as bytes."""
    low = int(ids.min())
    diff = (ids - np.uint32(low)).astype(np.uint32)
    cut = int(np.partition(diff, (len(diff) - 1) * percentile // 100)[(len(diff) - 1) * percentile // 100])
    width = cut.bit_length()
    odd = np.flatnonzero(diff >> np.uint32(width)) if width < 32 else np.zeros(0, np.int64)
    if width == 16:  # the same bits, without the detour over single ones
        packed = diff.astype("<u2").tobytes()
    else:
        bits = (diff[:, None] >> np.arange(width, dtype=np.uint32)).astype(np.uint8) & 1
        packed = np.packbits(bits.ravel(), bitorder="little").tobytes()
    return _HEAD.pack(low, width, len(odd), len(ids)) + packed + odd.astype("<u2").tobytes() + diff[odd].astype("<u4").tobytes()


def unpack_block(data: memoryview) -> np.ndarray:
    """Ids of one block."""
    low, width, n_odd, n = _HEAD.unpack_from(data, 0)
    at = _HEAD.size
    size = (n * width + 7) // 8
    if width == 16:
        diff = np.frombuffer(data, "<u2", n, at).astype(np.uint32)
    else:
        raw = np.zeros((n, 32), np.uint8)
        raw[:, :width] = np.unpackbits(np.frombuffer(data, np.uint8, size, at), count=n * width, bitorder="little").reshape(n, width)
        diff = np.packbits(raw, axis=1, bitorder="little").view("<u4").ravel().astype(np.uint32)
    at += size
    places = np.frombuffer(data, "<u2", n_odd, at)
    diff[places] = np.frombuffer(data, "<u4", n_odd, at + 2 * n_odd)
    return diff + np.uint32(low)


class TokenFileWriter:
    """Writes one file; ids go in document by document."""

    def __init__(self, out):
        self.out, self.at = out, 0
        self.starts: list[int] = []
        self.docs: list[tuple[int | None, int]] = []
        self.rest, self.n_rest, self.n_ids = [], 0, 0
        self._put(MAGIC)

    def _put(self, data: bytes) -> None:
        self.out.write(data)
        self.at += len(data)

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        """Append the ids of one document."""
        self.docs.append((doc_id, len(ids)))
        self.rest.append(ids)
        self.n_rest += len(ids)
        self.n_ids += len(ids)
        if self.n_rest >= 64 * BLOCK:
            self._flush(False)

    def _flush(self, last: bool) -> None:
        ids = np.concatenate(self.rest) if self.rest else np.zeros(0, np.uint32)
        whole = len(ids) if last else len(ids) // BLOCK * BLOCK
        for i in range(0, whole, BLOCK):
            self.starts.append(self.at)
            self._put(pack_block(ids[i : min(i + BLOCK, whole)]))
        self.rest, self.n_rest = [ids[whole:]], len(ids) - whole

    def close(self) -> None:
        """Write the last block and the footer."""
        self._flush(True)
        start = self.at
        lengths = np.array([n for _, n in self.docs], "<i8")
        self._put(np.array([d is None for d, _ in self.docs], np.uint8).tobytes())
        self._put(np.array([d or 0 for d, _ in self.docs], "<i8").tobytes())
        self._put((np.cumsum(lengths) - lengths).astype("<i8").tobytes())
        self._put(lengths.tobytes())
        self._put(np.array(self.starts, "<i8").tobytes())
        self._put(struct.pack("<QQQ", start, len(self.docs), len(self.starts)) + MAGIC)


class TokenFileReader:
    """Reads a file: any block, any document, or all documents in order."""

    def __init__(self, source):
        self.source = source
        tail = 24 + len(MAGIC)
        source.seek(0, io.SEEK_END)
        size = source.tell()
        source.seek(size - tail)
        end = source.read(tail)
        if end[24:] != MAGIC:
            raise ValueError("not a token file")
        self.table, n, blocks = struct.unpack("<QQQ", end[:24])
        source.seek(self.table)
        raw = source.read(size - tail - self.table)
        null = np.frombuffer(raw, np.uint8, n)
        ids, self.start, self.length = (np.frombuffer(raw, "<i8", n, n + 8 * n * k) for k in range(3))
        self.doc_id = [None if a else int(b) for a, b in zip(null, ids)]
        self.blocks = np.append(np.frombuffer(raw, "<i8", blocks, n + 24 * n), self.table)

    def ids(self, first: int, n: int) -> np.ndarray:
        """``n`` ids from place ``first`` of the file."""
        if not n:
            return np.zeros(0, np.uint32)
        a, b = first // BLOCK, (first + n - 1) // BLOCK + 1
        self.source.seek(int(self.blocks[a]))
        raw = memoryview(self.source.read(int(self.blocks[b] - self.blocks[a])))
        got = np.concatenate([unpack_block(raw[int(self.blocks[k] - self.blocks[a]) : int(self.blocks[k + 1] - self.blocks[a])]) for k in range(a, b)])
        return got[first - a * BLOCK : first - a * BLOCK + n]

    def document(self, k: int) -> np.ndarray:
        """Ids of the k-th document."""
        return self.ids(int(self.start[k]), int(self.length[k]))

    def documents(self, about: int = 256 * BLOCK) -> Iterator[tuple[int | None, int, np.ndarray]]:
        """(doc_id, start in the file, ids) of every document, read in long runs."""
        k, n = 0, len(self.doc_id)
        while k < n:
            to = max(k + 1, int(np.searchsorted(self.start, self.start[k] + about)))
            first = int(self.start[k])
            got = self.ids(first, int(self.start[to - 1] + self.length[to - 1]) - first)
            for i in range(k, to):
                a = int(self.start[i]) - first
                yield self.doc_id[i], int(self.start[i]), got[a : a + int(self.length[i])]
            k = to


class LibraryPieces(WordIds):
    """Ids of texts by the tokenizers library, which sees each new word once: one call for all new words of a group."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer, models, pre_tokenizers

        super().__init__(encoder(path))
        # the library's model without its own cache, behind a plain split: pieces are already normalised and byte-mapped
        self.model = models.BPE(vocab=self.rules.vocab, merges=list(self.rules.ranks), end_of_word_suffix=self.rules.suffix, cache_capacity=0)
        self.bare = Tokenizer(self.model)
        self.bare.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
        self.symbols = dict(enumerate(self.rules.symbol)) | {32: " "}
        self.ends = np.zeros(max(self.rules.names) + 1, bool)
        for i, s in self.rules.names.items():
            self.ends[i] = s.endswith(self.rules.suffix)

    def word_ids(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words, and where each word ends among them."""
        lists = [self.rules.pieces(w) for w in words]
        pieces = [p for x in lists for p in x]
        mapped = " ".join(pieces).encode().decode("latin-1").translate(self.symbols)
        ids = np.array(self.bare.encode_batch_fast([mapped], add_special_tokens=False)[0].ids, np.uint32)
        cuts = np.flatnonzero(self.ends[ids]) + 1
        if len(cuts) != len(pieces):
            single = [[t.id for t in self.model.tokenize("".join(self.rules.symbol[b] for b in p.encode()))] for p in pieces]
            ids, cuts = np.array([i for x in single for i in x], np.uint32), np.cumsum([len(x) for x in single])
        return ids, np.concatenate(([0], cuts))[np.cumsum([len(x) for x in lists])]


_LIBRARY: dict[str, LibraryPieces] = {}
KEPT["tokenfile"] = _LIBRARY.clear


def library_pieces(path: str) -> LibraryPieces:
    """The library encoder of this process."""
    if path not in _LIBRARY:
        _LIBRARY[path] = LibraryPieces(path)
    return _LIBRARY[path]


def opened(uri: str, mode: str):
    """A file of the shared folder for reading or writing, through the file system that its URI names."""
    fs, path = pafs.FileSystem.from_uri(uri)
    if mode == "w":
        fs.create_dir(path.rpartition("/")[0], recursive=True)
        return fs.open_output_stream(path)
    return fs.open_input_file(path)


MANIFEST = "part int, path string, n_docs bigint, n_ids bigint"


def write_token_files(docs: DataFrame, folder: str | None = None, vocabulary: str = VOCABULARY, end_id: int = END_ID) -> DataFrame:
    """Write every text's ids in doc_id order; returns the manifest, one row per file."""
    spark = docs.sparkSession
    ship_code(spark)
    folder = folder or fresh_path(spark, "tokens")
    ordered = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get()
        path = f"{folder}/{task.partitionId():06d}-{task.taskAttemptId()}.pfor"
        writer, out = None, None
        tokens = library_pieces(vocabulary_path(vocabulary))
        end = np.array([end_id], np.uint32)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                if writer is None:
                    out = opened(path, "w")
                    writer = TokenFileWriter(out)
                for d, ids in zip(part.column("doc_id").to_pylist(), tokens.encode(part.column("text").to_pylist())):
                    writer.add(d, np.concatenate((ids, end)))
        if writer is not None:
            writer.close()
            out.close()
            yield pa.RecordBatch.from_arrays([pa.array([task.partitionId()], pa.int32()), pa.array([path]), pa.array([len(writer.docs)], pa.int64()), pa.array([writer.n_ids], pa.int64())], ["part", "path", "n_docs", "n_ids"])

    return written(ordered.mapInArrow(worker_task("tokenfile", run), MANIFEST), "token-manifest")


def read_token_files(manifest: DataFrame) -> DataFrame:
    """One row per document from the files: place of its first id among all ids, ids, checksum."""
    spark = manifest.sparkSession
    rows = manifest.orderBy("part").collect()  # one row per file
    starts, total = [], 0
    for r in rows:
        starts.append((r["path"], total))
        total += r["n_ids"]
    files = spark.createDataFrame(starts, "path string, base bigint").repartition(max(1, len(starts)), "path")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, base in zip(batch.column("path").to_pylist(), batch.column("base").to_pylist()):
                with opened(path, "r") as f:
                    out: list[list] = [[], [], [], []]
                    for doc_id, start, ids in TokenFileReader(f).documents():
                        for column, x in zip(out, (doc_id, base + start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()))):
                            column.append(x)
                        if len(out[0]) >= 5000:
                            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], ["doc_id", "start", "n_tokens", "ids_crc32"])
                            out = [[], [], [], []]
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return files.mapInArrow(worker_task("tokenfile", run), "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint")


def op10_token_file(spark, sf_dir: str) -> DataFrame:
    """Contract digest: write all documents' ids, read the files back."""
    return read_token_files(write_token_files(spark.read.parquet(f"{sf_dir}/documents.parquet")))
