"""SentencePiece encoding and decoding for merge-type vocabularies, by an agenda of adjacent symbol pairs.

The agenda holds every adjacent pair whose concatenation is a piece; the
best-scored pair, the leftmost of equal ones, is merged until none is left.
Symbols that are no piece fall back to their UTF-8 bytes. A batch's new chunks
go through their agendas side by side, one merge a chunk and round, in arrays;
long chunks and those with unknown characters have a heap of their own.
"""

from __future__ import annotations

import hashlib
import heapq
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progagg.llm.chunk_ids import ChunkIds, code_points, ranges, text_of
from progagg.llm.common import give_back

SPACE = "▁"
#: Chunks whose ids a Python worker keeps; bounds its memory.
CACHE_CHUNKS = 500_000
BATCH_CHARS = 1 << 18  # characters of texts that are encoded and checked at once; a longer text goes alone
LONG_CHUNK = 64  # characters; longer chunks are rare, not kept and merged one by one
NEVER = np.iinfo(np.int32).max
SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


class PieceModel:
    """Vocabulary, scores and rules of a sentencepiece model file."""

    def __init__(self, path: str, cache_chunks: int = CACHE_CHUNKS):
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2 as pb

        self.library = sentencepiece.SentencePieceProcessor(model_file=path)
        proto = pb.ModelProto()
        with open(path, "rb") as f:
            proto.ParseFromString(f.read())
        norm, train = proto.normalizer_spec, proto.trainer_spec
        kinds = pb.ModelProto.SentencePiece
        if train.model_type != pb.TrainerSpec.BPE or norm.name != "identity" or norm.remove_extra_whitespaces or not norm.escape_whitespaces or train.treat_whitespace_as_suffix:
            raise ValueError("a merge-type model with identity normalisation is needed")
        if any(p.type in (kinds.USER_DEFINED, kinds.UNUSED) for p in proto.pieces):
            raise ValueError("user-defined and unused pieces are not supported")
        self.dummy = norm.add_dummy_prefix
        self.pieces = {p.piece: (i, p.score) for i, p in enumerate(proto.pieces) if p.type == kinds.NORMAL}
        self.bytes = {int(p.piece[3:5], 16): i for i, p in enumerate(proto.pieces) if p.type == kinds.BYTE}
        if len(self.bytes) != 256:
            raise ValueError("byte fallback is needed")
        self.end = train.eos_id
        surface = [p.piece.replace(SPACE, " ").encode() if p.type == kinds.NORMAL else b"" for p in proto.pieces]
        for b, i in self.bytes.items():
            surface[i] = bytes([b])
        self.surface = surface
        self.text = [str(i) for i in range(len(proto.pieces))]
        inner = {c for p in self.pieces for c in p[1:]} | {p[0] for p in self.pieces if len(p) > 1}
        #: chunks end before a run of spaces: no piece holds a space after another character
        if any(SPACE in p.lstrip(SPACE) for p in self.pieces):
            raise ValueError("a piece holds a space inside")
        self.alone = "\n" not in inner  # a line feed never joins a pair
        self.kept = ChunkIds(cache_chunks, LONG_CHUNK)
        self._pair_table()

    def _pair_table(self) -> None:
        """Sorted keys of the piece pairs that merge, with the order of the merge and its piece; piece of each character, or -1."""
        n = len(self.text)
        pieces = self.pieces
        made = [(pieces[p[:k]][0] * n + pieces[p[k:]][0], -score, i) for p, (i, score) in pieces.items() for k in range(1, len(p)) if p[:k] in pieces and p[k:] in pieces]
        key, worth, piece = (np.array(c) for c in zip(*made)) if made else (np.empty(0, np.int64),) * 3
        at = np.argsort(key)
        self.pair_key, self.pair_piece = key[at].astype(np.int64), piece[at].astype(np.int32)
        self.pair_order = np.unique(worth, return_inverse=True)[1].astype(np.int32)[at]
        self.of_char = np.full(0x110000, -1, np.int32)
        for p, (i, _) in pieces.items():
            if len(p) == 1:
                self.of_char[ord(p)] = i
        self.of_char[32] = self.of_char[ord(SPACE)]

    def _pairs(self, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(order, piece) of the merge of each symbol pair; NEVER where there is none."""
        key = a.astype(np.int64) * len(self.text) + b
        at = np.minimum(np.searchsorted(self.pair_key, key), len(self.pair_key) - 1)
        ok = self.pair_key[at] == key
        return np.where(ok, self.pair_order[at], NEVER), np.where(ok, self.pair_piece[at], -1)

    def merge_many(self, code: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids end to end, number of ids) of chunks given by their characters end to end and lengths.

        Each round takes the best-scored pair, the leftmost of equal ones, of every chunk that has one.
        """
        made: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []  # (chunks, their sizes, their ids)
        n_chunks, start, flat = len(size), np.cumsum(size) - size, self.of_char[code]
        known = (size <= LONG_CHUNK) & (np.minimum.reduceat(flat, start) >= 0) if n_chunks and len(self.pair_key) else np.zeros(n_chunks, bool)
        for k in np.flatnonzero(~known).tolist():
            ids = np.array(self.merge(text_of(code[start[k] : start[k] + size[k]]).replace(" ", SPACE)), np.int32)
            made.append((np.array([k]), np.array([len(ids)]), ids))
        flat, own, size = flat[np.repeat(known, size)], np.flatnonzero(known), size[known]
        chunk = np.repeat(np.arange(len(own)), size)
        order, piece = np.full(len(flat), NEVER, np.int32), np.full(len(flat), -1, np.int32)

        def renew(at: np.ndarray) -> None:
            """Look the pairs that begin at these places up again."""
            inside = at[(at >= 0) & (at + 1 < len(flat))]
            inside = inside[chunk[inside] == chunk[inside + 1]]
            order[at[at >= 0]] = NEVER
            order[inside], piece[inside] = self._pairs(flat[inside], flat[inside + 1])

        renew(np.arange(len(flat)))
        while len(own):
            start = np.cumsum(size) - size
            best = np.minimum.reduceat(order, start)
            done = best == NEVER
            if done.any():
                go = np.repeat(~done, size)
                made.append((own[done], size[done], flat[~go]))
                own, size, best = own[~done], size[~done], best[~done]
                if not len(own):
                    break
                flat, order, piece = flat[go], order[go], piece[go]
                chunk = np.repeat(np.arange(len(own)), size)
            hit = np.flatnonzero(order == best[chunk])
            first = np.ones(len(hit), bool)
            np.not_equal(chunk[hit[1:]], chunk[hit[:-1]], out=first[1:])
            at = hit[first]  # one place in every chunk
            flat[at] = piece[at]
            left = np.ones(len(flat), bool)
            left[at + 1] = False
            flat, order, piece, chunk, size = flat[left], order[left], piece[left], chunk[left], size - 1
            at = at - np.arange(len(at))
            renew(at)
            before = at[at > 0] - 1
            renew(before[chunk[before] == chunk[before + 1]])
        sizes = np.zeros(n_chunks, np.int64)
        for own, size, _ in made:
            sizes[own] = size
        out, start = np.empty(int(sizes.sum()), np.int32), np.cumsum(sizes) - sizes
        for own, size, ids in made:
            out[ranges(start[own], size)] = ids
        return out, sizes

    def merge(self, chunk: str) -> list[int]:
        """Ids of one chunk by the agenda."""
        pieces = self.pieces
        sym = list(chunk)
        n = len(sym)
        left, right = list(range(-1, n - 1)), [*range(1, n), -1]
        agenda = []
        for i in range(n - 1):
            got = pieces.get(sym[i] + sym[i + 1])
            if got:
                agenda.append((-got[1], i, i + 1, sym[i] + sym[i + 1]))
        heapq.heapify(agenda)
        while agenda:
            _, a, b, both = heapq.heappop(agenda)
            if sym[a] is None or sym[b] is None or right[a] != b or len(sym[a]) + len(sym[b]) != len(both):
                continue  # one of the two has been merged since
            sym[a], sym[b] = both, None
            c = right[a] = right[b]
            if c >= 0:
                left[c] = a
                got = pieces.get(both + sym[c])
                if got:
                    heapq.heappush(agenda, (-got[1], a, c, both + sym[c]))
            p = left[a]
            if p >= 0:
                got = pieces.get(sym[p] + both)
                if got:
                    heapq.heappush(agenda, (-got[1], p, a, sym[p] + both))
        ids: list[int] = []
        for s in sym:
            if s is not None:
                got = pieces.get(s)
                ids.extend([got[0]] if got else [self.bytes[b] for b in s.encode("utf-8")])
        return ids

    def encode(self, text: str) -> list[int]:
        """Ids of one whole text, each chunk by the heap."""
        if not text:
            return []
        text = ((" " if self.dummy else "") + text).replace(" ", SPACE)
        chunks = re.findall(f"{SPACE}+[^{SPACE}]*|[^{SPACE}]+", text)
        return [i for c in chunks for p in (filter(None, re.split("(\n)", c)) if self.alone else [c]) for i in self.merge(p)]

    def decode(self, ids: list[int]) -> str:
        """Text of ids: control ids give nothing, the prefix space goes, bytes that are no UTF-8 become U+FFFD."""
        text = b"".join([self.surface[i] for i in ids]).decode("utf-8", "replace")
        return text[1:] if self.dummy and text.startswith(" ") else text

    def ids_of(self, texts: list[str]) -> list[np.ndarray]:
        """Ids of each whole text; the chunks of all the texts that are not kept are merged together.

        A chunk is a run of spaces with what follows it, or a line feed.
        """
        code = code_points("".join([" " + t if self.dummy else t for t in texts if t]))
        code = np.where(code == ord(SPACE), np.uint32(32), code)
        ends = np.cumsum([len(t) + self.dummy if t else 0 for t in texts])
        first = (code == 32) & (np.append(0, code[:-1]) != 32)
        if self.alone:
            feed = code == 10
            first[feed] = True
            first[1:] |= feed[:-1]
        first[[e - len(t) - self.dummy for e, t in zip(ends.tolist(), texts) if t]] = True
        start = np.flatnonzero(first)
        ids, count = self.kept.ids(code, start, np.diff(np.append(start, len(code))), self.merge_many)
        upto = np.append(0, np.cumsum(count))[np.append(0, np.searchsorted(start, ends))].tolist()
        return [ids[a:b] for a, b in zip(upto, upto[1:])]


_MODELS: dict[str, PieceModel] = {}


def piece_model(path: str) -> PieceModel:
    """The model of a Python worker; another file takes its place."""
    if path not in _MODELS:
        _MODELS.clear()
        _MODELS[path] = PieceModel(path)
    return _MODELS[path]


def _batches(texts: Iterator[str]) -> Iterator[list[str]]:
    part: list[str] = []
    held = 0
    for t in texts:
        if part and held + len(t) > BATCH_CHARS:
            yield part
            part, held = [], 0
        part.append(t)
        held += len(t)
    if part:
        yield part


def digests(model: PieceModel, texts: Iterator[str], check: bool = True) -> Iterator[tuple[int, str, str]]:
    """(ids with the end id, sha256 of the ids, sha256 of the decoded text) of each whole text.

    With ``check`` the library encodes every text as well and decodes the ids;
    a text that differs goes through its heaps once more, and raises if that
    differs, too. Without, the operator decodes.
    """
    end, names = model.text[model.end], model.text
    for part in _batches(texts):
        made = model.ids_of(part)
        if check:
            found = model.library.encode(part, num_threads=1)
            for text, own, ids in zip(part, made, found):
                if not np.array_equal(own, ids) and model.encode(text) != ids:  # two chunks of one hash would get there
                    raise AssertionError(f"differs from the library: {text[:200]!r}")
            decoded = model.library.decode(found, num_threads=1)
        else:
            found = [own.tolist() for own in made]
            decoded = map(model.decode, found)
        for ids, text in zip(found, decoded):
            said = " ".join([*[names[i] for i in ids], end])
            yield len(ids) + 1, hashlib.sha256(said.encode()).hexdigest(), hashlib.sha256(text.encode("utf-8")).hexdigest()


def encode_documents(docs: DataFrame, model_path: str, check: bool = True) -> DataFrame:
    """Token count, id digest and decoded-text digest of every row's whole text.

    ``check`` holds the ids of each Arrow batch against the sentencepiece
    library and decodes them with it; without, the operator decodes. Null
    and empty text give the end id alone and an empty decoded text; ids may be
    null or repeat; a long text is encoded whole, in a batch of its own; an
    empty table gives an empty result; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = piece_model(model_path)
        for b in batches:
            column = b.column("text")
            counts, ids, decoded = zip(*digests(model, (v.as_py() for v in column), check)) if b.num_rows else ((), (), ())
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array(counts, pa.int64()), pa.array(ids, pa.string()), pa.array(decoded, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])
        give_back()

    return docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).mapInArrow(run, SCHEMA)


def encode_ids(docs: DataFrame, model_path: str) -> DataFrame:
    """The ids themselves: every column of ``docs`` and ``token_ids`` (with the end id)."""
    from pyspark.sql.types import ArrayType, IntegerType, StructType

    schema = StructType([*docs.schema.fields]).add("token_ids", ArrayType(IntegerType()))
    if "token_ids" in docs.columns:
        raise ValueError("documents already have a column token_ids")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = piece_model(model_path)
        for b in batches:
            texts = (v.as_py() or "" for v in b.column("text"))
            ids = [np.append(own, model.end) for part in _batches(texts) for own in model.ids_of(part)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(ids, pa.list_(pa.int32()))], names=[*b.schema.names, "token_ids"])
        give_back()

    return docs.mapInArrow(run, schema)
