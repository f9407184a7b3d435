import hashlib
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from progagg.llm import piece_bpe as pb
from progagg.llm.queries import queries, tokenizer_path

PATH = tokenizer_path("piece_bpe_32k.model")
MODEL = pb.PieceModel(PATH, cache_chunks=50)


@settings(max_examples=300, deadline=None)
@given(st.text(st.one_of(st.sampled_from(list(" \n\t▁aAeéthe<s>0123.,\"\x00日ß")), st.characters(exclude_categories=["Cs"])), max_size=60))
def test_equals_the_library(text):
    ids = [*MODEL.library.encode(text), 2]
    assert MODEL.encode(text) == ids[:-1] and MODEL.decode(ids) == MODEL.library.decode(ids)
    for check in (True, False):
        assert next(pb.digests(MODEL, [text], check)) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(MODEL.library.decode(ids).encode()).hexdigest())


def test_long_chunks_and_ties():
    rng = random.Random(0)
    texts = ["a" * 3000, " " * 500 + "x", "".join(rng.choice("abcdeé") for _ in range(5000)), "aaaa aaaaa aaaaaa", *["".join(rng.choice("aabn") for _ in range(rng.randrange(1, 64))) for _ in range(2000)]]
    assert list(pb.digests(MODEL, texts)) == list(pb.digests(MODEL, texts, False))
    chunks = ["a", "\n", "日", "x日y", " ", *texts]
    ids, sizes = MODEL.merge_many(np.array([ord(c) for x in chunks for c in x], np.uint32), np.array([len(x) for x in chunks]))
    assert [list(x) for x in np.split(ids, np.cumsum(sizes)[:-1])] == [MODEL.merge(c.replace(" ", pb.SPACE)) for c in chunks]


@settings(max_examples=200, deadline=None)
@given(st.lists(st.text(st.sampled_from(list(" \n▁aeést日.,")), max_size=30), max_size=6))
def test_texts_do_not_mix(texts):
    assert [x.tolist() for x in MODEL.ids_of(texts)] == [MODEL.library.encode(t) for t in texts]


def test_odd_documents(odd_docs, no_docs, odd_rows):
    rows = pb.encode_documents(odd_docs, PATH, check=True).collect()
    want = sorted((x[0] is not None, x[0] or 0, len(MODEL.library.encode(x[1] or "")) + 1) for x in odd_rows)
    assert sorted((r.doc_id is not None, r.doc_id or 0, r.n_tokens) for r in rows) == want
    assert pb.encode_documents(no_docs, PATH).count() == 0
    wide = pb.encode_ids(odd_docs, PATH)
    assert wide.columns == [*odd_docs.columns, "token_ids"] and wide.where("doc_id = 2").head().token_ids == [2]


def test_query(spark, sf):
    got = {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in queries()["op10_piece_agenda"](spark, sf).collect()}
    for r in spark.read.parquet(f"{sf}/documents.parquet").collect():
        ids = [*MODEL.library.encode(r.text or ""), 2]
        assert got[r.doc_id] == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(MODEL.library.decode(ids).encode()).hexdigest())


def test_default_checks_every_batch(monkeypatch):
    import inspect

    assert inspect.signature(pb.encode_documents).parameters["check"].default is True
    monkeypatch.setattr(pb, "BATCH_CHARS", 30)
    texts = ["the text", "", " the  é\n日", "a text that is longer than a batch may be"] * 60
    model = pb.PieceModel(PATH)
    assert list(pb.digests(model, texts)) == list(pb.digests(model, texts, False))
    wrong = pb.PieceModel(PATH)
    wrong.ids_of(["a text"])
    wrong.kept.flat = wrong.kept.flat + 1
    assert wrong.ids_of(["a text"])[0].tolist() != wrong.library.encode("a text")
    assert list(pb.digests(wrong, texts)) == list(pb.digests(model, texts))
    monkeypatch.setattr(wrong, "encode", lambda text: [1])
    with pytest.raises(AssertionError):
        list(pb.digests(wrong, texts))


def test_a_batch_of_new_chunks_takes_little_memory():
    import tracemalloc

    rng = random.Random(0)
    words = ["".join(rng.choice("etaoinshrdlu") for _ in range(rng.randrange(2, 12))) for _ in range(60_000)]
    texts = [" ".join(rng.choice(words) for _ in range(300)) for _ in range(600)]
    model = pb.PieceModel(PATH)
    assert sum(map(len, texts)) > 1 << 20
    tracemalloc.start()
    try:
        before = tracemalloc.get_traced_memory()[0]
        assert sum(1 for _ in pb.digests(model, iter(texts))) == len(texts)
        assert tracemalloc.get_traced_memory()[1] - before < 32_000_000
    finally:
        tracemalloc.stop()


def test_a_task_gives_its_free_memory_back(spark, monkeypatch):
    import ctypes
    import sys
    from pathlib import Path

    import pyarrow as pa
    from progagg.llm.common import give_back

    class Docs:  # hands over what a task runs
        columns, schema = ["doc_id", "text"], spark.createDataFrame([], "doc_id long, text string").schema
        select = lambda self, *a: self
        mapInArrow = lambda self, run, schema: run

    calls = []
    monkeypatch.setattr(pb, "give_back", lambda: calls.append(1))
    for f in (pb.encode_documents, pb.encode_ids):
        out = f(Docs(), PATH)(iter([pa.RecordBatch.from_pydict({"doc_id": [1, 2], "text": ["a text", ""]})] * 2))
        assert sum(b.num_rows for b in out) == 4
    assert calls == [1, 1]
    if sys.platform == "linux" and hasattr(ctypes.CDLL(None), "malloc_trim"):
        held = lambda: int(Path("/proc/self/statm").read_text().split()[1]) * 4096
        blocks = [bytes(2000) for _ in range(50_000)]
        blocks = blocks[::25]  # what is left keeps the heap from shrinking by itself
        full = held()
        give_back()
        assert full - held() > 30_000_000
