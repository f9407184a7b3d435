"""Token-id files: ids in fixed-size blocks, transposed to byte or bit planes, each plane zstandard-compressed.

File layout (little-endian): magic; the chunks' compressed planes; then the
footer (zstandard JSON head: chunk index, row count; id and length columns in
the same plane form), its length as uint32, and the magic again.
"""

from __future__ import annotations

import json
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from progagg.llm.chunk_ids import ChunkIds, code_points, text_of
from progagg.llm.common import open_fs, read_tasks, scratch, small_batches
from progagg.llm.shingles import slices

MAGIC = b"PAGGIDS1"
BLOCK_IDS = 1 << 16
ZSTD_LEVEL = 3
#: Words whose ids a Python worker keeps; bounds its memory.
CACHE_WORDS = 500_000
KEPT_CHARS = 64  # longer words are rare and not kept
BATCH_CHARS = 1 << 20  # characters of texts that are encoded at once; a longer text goes alone
INDEX_SCHEMA = "part long, file string, n_docs long, n_ids long"
READ_SCHEMA = "doc_id long, start long, n_tokens long, ids_crc32 long"


def byte_planes(ids: np.ndarray) -> list[bytes]:
    """Plane k holds byte k of every id."""
    as_bytes = np.ascontiguousarray(ids).view(np.uint8).reshape(len(ids), ids.dtype.itemsize)
    return [p.tobytes() for p in np.ascontiguousarray(as_bytes.T)]


def bit_planes(ids: np.ndarray) -> list[bytes]:
    """Plane k holds bit k of every id, eight ids a byte."""
    as_bits = np.unpackbits(np.ascontiguousarray(ids).view(np.uint8).reshape(len(ids), -1), axis=1, bitorder="little")
    return [p.tobytes() for p in np.packbits(np.ascontiguousarray(as_bits.T), axis=1, bitorder="little")]


def from_planes(planes: list[bytes | None], n: int, kind: str, dtype: str) -> np.ndarray:
    width = np.dtype(dtype).itemsize
    if kind == "byte":
        grid = np.zeros((width, n), np.uint8)
        for k, p in enumerate(planes):
            if p is not None:
                grid[k] = np.frombuffer(p, np.uint8)
        return np.ascontiguousarray(grid.T).view(dtype).reshape(n)
    grid = np.zeros((8 * width, n), np.uint8)
    for k, p in enumerate(planes):
        if p is not None:
            grid[k] = np.unpackbits(np.frombuffer(p, np.uint8), count=n, bitorder="little")
    return np.packbits(np.ascontiguousarray(grid.T), axis=1, bitorder="little").view(dtype).reshape(n)


def pack_block(ids: np.ndarray, kind: str, codec) -> tuple[bytes, list[int]]:
    """Compressed planes end to end, and their lengths; an all-zero plane has length 0."""
    planes = [codec.compress(p) if p.strip(b"\0") else b"" for p in (byte_planes if kind == "byte" else bit_planes)(ids)]
    return b"".join(planes), [len(p) for p in planes]


def unpack_block(data: bytes, lengths: list[int], n: int, kind: str, dtype: str, codec) -> np.ndarray:
    planes, at = [], 0
    for length in lengths:
        planes.append(codec.decompress(data[at : at + length]) if length else None)
        at += length
    return from_planes(planes, n, kind, dtype)


class Writer:
    """Streams rows of ids into one file; holds one block at a time."""

    def __init__(self, out, kind: str = "byte", block: int = BLOCK_IDS):
        import zstandard

        self.out, self.kind, self.block, self.at = out, kind, block, len(MAGIC)
        self.codec = zstandard.ZstdCompressor(level=ZSTD_LEVEL)
        self.held: list[np.ndarray] = []
        self.n_held = self.n_ids = 0
        self.keys: list[int | None] = []
        self.lengths: list[int] = []
        self.chunks: list[list] = []
        out.write(MAGIC)

    def add(self, key: int | None, ids: np.ndarray) -> None:
        self.keys.append(key)
        self.lengths.append(len(ids))
        self.held.append(ids)
        self.n_held += len(ids)
        if self.n_held >= self.block:
            self._flush(False)

    def _flush(self, last: bool) -> None:
        ids = np.concatenate(self.held) if self.held else np.empty(0, np.uint32)
        whole = len(ids) if last else len(ids) // self.block * self.block
        for a in range(0, whole, self.block):
            part = ids[a : min(a + self.block, whole)]
            data, planes = pack_block(part.astype("<u4"), self.kind, self.codec)
            self.out.write(data)
            self.chunks.append([self.at, len(part), planes])
            self.at += len(data)
            self.n_ids += len(part)
        self.held = [ids[whole:]] if whole < len(ids) else []
        self.n_held = len(ids) - whole

    def close(self) -> tuple[int, int]:
        self._flush(True)
        keys = np.array([0 if k is None else k for k in self.keys], "<i8")
        nulls = [i for i, k in enumerate(self.keys) if k is None]
        tail, columns = b"", []
        for x in (keys, np.array(self.lengths, "<i8")):
            data, planes = pack_block(x, "byte", self.codec) if len(x) else (b"", [])
            tail += data
            columns.append(planes)
        head = self.codec.compress(json.dumps({"kind": self.kind, "chunks": self.chunks, "rows": len(self.keys), "columns": columns, "nulls": nulls}).encode())
        self.out.write(tail + head + struct.pack("<II", len(tail), len(head)) + MAGIC)
        return len(self.keys), self.n_ids


class Reader:
    """Random access to one file by its chunk index."""

    def __init__(self, file):
        import zstandard

        self.file, self.codec = file, zstandard.ZstdDecompressor()
        size = file.size()
        file.seek(size - 8 - len(MAGIC))
        end = file.read(8 + len(MAGIC))
        if end[8:] != MAGIC:
            raise ValueError("not a complete token-id file")
        n_tail, n_head = struct.unpack("<II", end[:8])
        file.seek(size - 8 - len(MAGIC) - n_head - n_tail)
        tail = file.read(n_tail)
        head = json.loads(self.codec.decompress(file.read(n_head)))
        self.kind, self.chunks, n = head["kind"], head["chunks"], head["rows"]
        cut = sum(head["columns"][0])
        self.keys = unpack_block(tail[:cut], head["columns"][0], n, "byte", "<i8", self.codec) if n else np.empty(0, np.int64)
        self.lengths = unpack_block(tail[cut:], head["columns"][1], n, "byte", "<i8", self.codec) if n else np.empty(0, np.int64)
        self.nulls = set(head["nulls"])

    def chunk(self, k: int) -> np.ndarray:
        at, n, planes = self.chunks[k]
        self.file.seek(at)
        return unpack_block(self.file.read(sum(planes)), planes, n, self.kind, "<u4", self.codec)

    def rows(self) -> Iterator[tuple[int | None, np.ndarray]]:
        """Every row's key and ids, in order; holds a chunk and a row at a time."""
        k, have = 0, np.empty(0, np.uint32)
        for i, length in enumerate(self.lengths.tolist()):
            parts, got = [have[:length]], min(len(have), length)
            have = have[got:]
            while got < length:
                have = self.chunk(k)
                k += 1
                take = min(len(have), length - got)
                parts.append(have[:take])
                have, got = have[take:], got + take
            yield None if i in self.nulls else int(self.keys[i]), np.concatenate(parts) if len(parts) > 1 else parts[0]


def _kinds() -> np.ndarray:
    """Kind of a character: 1 letter, 2 digit, 3 other ASCII sign, 9 space or line feed, 0 what may act with its neighbours."""
    kind = np.zeros(0x251, np.uint8)
    kind[33:127] = 3
    kind[[ord(c) for c in "'<|>"]] = 0  # contractions, added tokens
    for a, b in ((ord("A"), ord("Z")), (ord("a"), ord("z")), (0xC0, 0x24F)):
        kind[a : b + 1] = 1
    kind[[0xD7, 0xF7, 0x130]] = 0  # no letters; a letter whose small form is two characters
    kind[ord("0") : ord("9") + 1] = 2
    kind[[32, 10]] = 9
    return kind


_KIND = _kinds()


class WordEncoder:
    """Ids of whole texts by the tokenizers library, each distinct chunk encoded once.

    For a tokenizer that drops white space a text's ids are its words' ids in
    order (``by_word``). For one that parts words into runs of letters, single
    digits and runs of other signs besides (``by_run``), words of plain letters,
    digits and signs are cut further, and their ids are those of the parts, in
    small letters. Both are tried on words of every kind when the encoder is
    made; other tokenizers get whole words or whole texts. The ids of a bounded
    number of chunks are kept.
    """

    def __init__(self, path: str, cache_words: int = CACHE_WORDS):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.kept = ChunkIds(cache_words, KEPT_CHARS)
        end = getattr(self.tok.model, "end_of_word_suffix", None)
        names = self.tok.get_vocab(with_added_tokens=True)
        self.ends = np.zeros(max(names.values()) + 1, bool)
        if end:
            self.ends[[i for t, i in names.items() if t.endswith(end)]] = True
        self.by_word = self._alike("a the\nqz, X <x's", ["a", "the", "qz,", "X", "<x's"])
        self.by_run = self.by_word and self._tries_runs()

    def _whole(self, text: str) -> list[int]:
        return self.tok.encode(text, add_special_tokens=False).ids

    def _alike(self, text: str, parts: list[str]) -> bool:
        return self._whole(text) == [i for p in parts for i in self._whole(p)]

    def _tries_runs(self) -> bool:
        signs = [chr(c) for c in range(33, 127) if _KIND[c] == 3]
        letters = [chr(c) for c in range(0xC0, 0x250) if _KIND[c] == 1]
        words = ["Training42", "x1y22.", "(a-b)_c", "ÉtéÀ", "QZxvw#%&", *[f"a{s}1{s}{s}b" for s in signs], *[f"a{c}1.{c}" for c in letters]]
        return all(self._alike(w, self._runs(w)) for w in words)

    @staticmethod
    def _runs(word: str) -> list[str]:
        code = code_points(word)
        start, size, code = WordEncoder._cut(code, True)
        return [text_of(code[a : a + n]) for a, n in zip(start.tolist(), size.tolist())]

    @staticmethod
    def _cut(code: np.ndarray, by_run: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(start, size) of the chunks, and the characters, those of cut words in small letters."""
        kind = _KIND[np.minimum(code, len(_KIND) - 1)]
        gap = kind == 9
        first = ~gap & np.append(True, gap[:-1])
        word = np.flatnonzero(first)
        if by_run and len(word):
            plain = np.zeros(len(code), bool)
            plain[word[0] :] = np.repeat(np.minimum.reduceat(kind, word) > 0, np.diff(np.append(word, len(code))))
            plain &= ~gap
            first |= plain & ((kind != np.append(9, kind[:-1])) | (kind == 2))
            capital = ((code >= 65) & (code <= 90)) | ((code >= 0xC0) & (code <= 0xDE))
            code = np.where(plain & capital & (kind == 1), code + np.uint32(32), code)
        start = np.flatnonzero(first)
        return start, np.add.reduceat((~gap).astype(np.int64), start) if len(start) else start, code

    def _made(self, code: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of new chunks: cut ones in one call, told apart by the ends of words; others one by one."""
        text, upto = text_of(code), np.append(0, np.cumsum(size)).tolist()
        chunks = [text[a:b] for a, b in zip(upto, upto[1:])]
        kind = _KIND[np.minimum(code, len(_KIND) - 1)]
        plain = np.minimum.reduceat(kind, np.array(upto[:-1])) > 0 if self.by_run and chunks and self.ends.any() else np.zeros(len(chunks), bool)
        joined = np.flatnonzero(plain)
        made: list = [None] * len(chunks)
        if len(joined):
            ids = np.array(self.tok.encode_batch_fast([" ".join([chunks[k] for k in joined])], add_special_tokens=False)[0].ids, np.int32)
            last = np.flatnonzero(self.ends[ids])
            if len(last) == len(joined) and last[-1] == len(ids) - 1:
                for k, a, b in zip(joined.tolist(), np.append(0, last[:-1] + 1).tolist(), (last + 1).tolist()):
                    made[k] = ids[a:b]
        made = [self._whole(c) if m is None else m for c, m in zip(chunks, made)]
        sizes = np.array([len(m) for m in made], np.int64)
        return np.concatenate([np.asarray(m, np.int32) for m in made]) if made else np.empty(0, np.int32), sizes

    def ids_of(self, texts: list[str]) -> list[np.ndarray]:
        """Ids of each whole text."""
        if not self.by_word:
            return [np.array(self._whole(t), np.int32) for t in texts]
        code = code_points("\n".join(texts))
        ends = np.cumsum([len(t) + 1 for t in texts])
        start, size, code = self._cut(code, self.by_run)
        ids, count = self.kept.ids(code, start, size, self._made)
        upto = np.append(0, np.cumsum(count))[np.append(0, np.searchsorted(start, ends))].tolist()
        return [ids[a:b] for a, b in zip(upto, upto[1:])]


_ENCODERS: dict[tuple, WordEncoder] = {}


def word_encoder(path: str) -> WordEncoder:
    """The encoder of a Python worker; another vocabulary file takes its place."""
    if path not in _ENCODERS:
        _ENCODERS.clear()
        _ENCODERS[path] = WordEncoder(path)
    return _ENCODERS[path]


def write_token_files(docs: DataFrame, tokenizer_path: str, end_id: int = 2, kind: str = "byte", folder: str | None = None) -> tuple[str, DataFrame]:
    """Encode every whole text and write ids in ascending doc_id order; (folder, file index).

    Rows are range-partitioned and sorted by id; each partition is one file
    whose ids follow those of the files before it. A task writes under a name
    of its own and renames it, and only names that the committed index lists
    count, so repeated tasks do no harm. Null text is empty (its row holds the
    end id alone); null ids come first; rows repeating an id go in order of
    text; an empty table gives no files. Other columns are ignored.
    """
    spark = docs.sparkSession
    folder = folder or scratch(spark, "token-ids")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        enc, end = word_encoder(tokenizer_path), np.array([end_id], np.int32)
        fs, root = open_fs(folder)
        writer = out = None
        part = TaskContext.get().partitionId()
        name = f"ids-{part:06d}-{uuid.uuid4().hex}.bin"
        for b in batches:
            if writer is None and b.num_rows:
                fs.create_dir(root, recursive=True)
                out = fs.open_output_stream(f"{root}/.{name}")
                writer = Writer(out, kind)
            for own in slices(b, "text", BATCH_CHARS):
                for key, ids in zip(own.column("doc_id").to_pylist(), enc.ids_of(own.column("text").to_pylist())):
                    writer.add(key, np.concatenate((ids, end)).astype("<u4"))
        if writer is not None:
            n_docs, n_ids = writer.close()
            out.close()
            fs.move(f"{root}/.{name}", f"{root}/{name}")
            yield pa.RecordBatch.from_pydict({"part": [part], "file": [name], "n_docs": [n_docs], "n_ids": [n_ids]})

    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    with small_batches(spark):
        rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text").mapInArrow(run, INDEX_SCHEMA).write.parquet(f"{folder}/index")
    return folder, spark.read.schema(INDEX_SCHEMA).parquet(f"{folder}/index")


def read_token_files(folder: str, index: DataFrame) -> DataFrame:
    """From the files: every row's id, first position in the whole id stream, length and checksum.

    The index has one row per file, so numbering the files is a window over
    file rows, not over documents.
    """
    order = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    files = index.withColumn("base", F.coalesce(F.sum("n_ids").over(order), F.lit(0)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = open_fs(folder)
        for b in batches:
            for name, base in zip(b.column("file").to_pylist(), b.column("base").to_pylist()):
                with fs.open_input_file(f"{root}/{name}") as f:
                    rows, at = [], base
                    for key, ids in Reader(f).rows():
                        rows.append((key, at, len(ids), zlib.crc32(ids.astype("<u4").tobytes())))
                        at += len(ids)
                        if len(rows) == 20_000:
                            yield _frame(rows)
                            rows = []
                    yield _frame(rows)

    # a number of its own, for partitions of a few small rows would be put together into one task
    return files.repartition(read_tasks(index), F.col("file")).mapInArrow(run, READ_SCHEMA)


def _frame(rows: list[tuple]) -> pa.RecordBatch:
    columns = zip(*rows) if rows else [()] * 4
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["doc_id", "start", "n_tokens", "ids_crc32"])
