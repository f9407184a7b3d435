import io
import random
import zlib

import numpy as np
import pytest
from progagg.llm import token_store as ts
from progagg.llm.queries import queries, tokenizer_path
from tokenizers import Tokenizer

PATH = tokenizer_path("word_bpe_49k.json")


class _File(io.BytesIO):
    def size(self):
        return len(self.getvalue())


@pytest.mark.parametrize("kind", ["byte", "bit"])
@pytest.mark.parametrize("block", [3, 8, 1000])
def test_files_give_back_rows(kind, block):
    rng = np.random.default_rng(1)
    rows = [(k, rng.integers(0, 1 << 20, n).astype("<u4")) for k, n in ((4, 0), (None, 5), (-7, 17), (1 << 40, 1), (9, 2500))]
    out = _File()
    w = ts.Writer(out, kind, block)
    for k, ids in rows:
        w.add(k, ids)
    assert w.close() == (5, 2523)
    back = list(ts.Reader(out).rows())
    assert [k for k, _ in back] == [k for k, _ in rows]
    assert all(np.array_equal(a, b) for (_, a), (_, b) in zip(back, rows))


def test_planes_are_inverse():
    ids = np.array([0, 1, 2, 65535, 1 << 31, 7], "<u4")
    for f, kind in ((ts.byte_planes, "byte"), (ts.bit_planes, "bit")):
        assert np.array_equal(ts.from_planes(f(ids), 6, kind, "<u4"), ids)


def test_incomplete_file_is_refused():
    with pytest.raises(ValueError):
        ts.Reader(_File(b"PAGGIDS1 and no footer at all"))


def test_words_equal_whole_texts(odd_rows):
    enc, tok = ts.WordEncoder(PATH, cache_words=30), Tokenizer.from_file(PATH)
    assert enc.by_word and enc.by_run
    rng = random.Random(2)
    odd = "abzAQZ019.,;:!?#%&()_-'<|>\\\"~ \n\téÉßŐĲİÿŸ×÷ʼn\u0301日本Σς½²\u00a0\u2003\r"
    texts = [r[1] or "" for r in odd_rows] + ["".join(rng.choice(odd) for _ in range(rng.randrange(30))) for _ in range(4000)] + ["it's <|endoftext|>x", "don't 's 'S a'll", "x" * 300 + " y"]
    for at in range(0, len(texts), 50):
        part = texts[at : at + 50]
        assert [x.tolist() for x in enc.ids_of(part)] == [tok.encode(t, add_special_tokens=False).ids for t in part]
    other = ts.WordEncoder(tokenizer_path("byte_bpe_50k.json"))
    assert not other.by_word
    assert other.ids_of(["two  words"])[0].tolist() == other.tok.encode("two  words", add_special_tokens=False).ids


def test_odd_documents(odd_docs, no_docs, odd_rows):
    tok = Tokenizer.from_file(PATH)
    got = sorted((r.doc_id is not None, r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in ts.read_token_files(*ts.write_token_files(odd_docs, PATH)).collect())
    rows, at = [], 0
    for i, text in sorted(((r[0], r[1] or "") for r in odd_rows), key=lambda r: (r[0] is not None, r[0] or 0, r[1])):
        ids = tok.encode(text, add_special_tokens=False).ids + [2]
        rows.append((i is not None, i, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    assert got == sorted(rows)
    assert ts.read_token_files(*ts.write_token_files(no_docs, PATH)).count() == 0


def test_query_against_whole_texts(spark, sf):
    tok, at = Tokenizer.from_file(PATH), 0
    got = {r.doc_id: r for r in queries()["op1_token_planes"](spark, sf).collect()}
    for r in sorted(spark.read.parquet(f"{sf}/documents.parquet").collect(), key=lambda r: r.doc_id):
        ids = tok.encode(r.text or "", add_special_tokens=False).ids + [2]
        assert (got[r.doc_id].start, got[r.doc_id].n_tokens, got[r.doc_id].ids_crc32) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
