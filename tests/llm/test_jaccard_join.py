import random
import re

import numpy as np
import pyarrow as pa
from hypothesis import given, settings
from hypothesis import strategies as st
from progagg.llm import jaccard_join as jj
from progagg.llm import shingles as sh


def brute_set(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    return frozenset(tuple(words[i : i + 5]) for i in range(len(words) - 4)) if len(words) >= 5 else frozenset([tuple(words)] if words else [])


def brute_components(rows):
    sets = {i: brute_set(t) for i, t in rows}
    up = {i: i for i in sets}

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[:k]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                x, y = sorted((top(a), top(b)))
                up[y] = x
    return {i: (len(sets[i]), top(i)) for i in ids}


def variants(seed, groups=12, size=8):
    rng = random.Random(seed)
    vocabulary = [f"w{k}" for k in range(400)]
    passage = " ".join(rng.choices(vocabulary, k=60))
    rows, i = [], 0
    for g in range(groups):
        base = rng.choices(vocabulary, k=rng.choice([3, 5, 6, 8, 12, 30, 90, 300]))
        for _ in range(size):
            own = list(base)
            for _ in range(rng.choice([0, 0, 1, 1, 2, 4])):
                own[rng.randrange(len(own))] = rng.choice(vocabulary)
            rows.append((i, " ".join(own) + (" " + passage if g % 3 == 0 else "")))
            i += 1
    return rows


def test_sets_match_brute_force():
    rng = random.Random(5)
    texts = ["".join(rng.choice(" \n\t\x0baB éÉ\x85 ") for _ in range(rng.randrange(60))) for _ in range(400)]
    texts += ["", "x" * (3 * sh.BLOCK_BYTES) + " y Z", "ab " * (sh.BLOCK_BYTES // 2)]
    assert [len(h) for h in sh.arrow_sets(pa.array(texts))] == [len(brute_set(t)) for t in texts]
    pair = sh.arrow_sets(pa.array(["Aa BB cc dd ee ff", "aa bb cc dd ee ff gg"]))
    assert sh.overlap(*pair) == 2


@settings(max_examples=150, deadline=None)
@given(st.integers(1, 400), st.integers(0, 100), st.integers(0, 100), st.integers(0, 1 << 32))
def test_similar_sets_share_a_signature(common, only_a, only_b, seed):
    rng = np.random.default_rng(seed)
    values = np.unique(rng.integers(0, 1 << 63, common + only_a + only_b).astype(np.uint64) * np.uint64(2))
    rng.shuffle(values)
    a, b = np.sort(values[: common + only_a]), np.sort(np.concatenate((values[:common], values[common + only_a :])))
    both = sh.overlap(a, b)
    gap = len(a) + len(b) - 2 * both
    assert sh.sketch_distance(sh.parity_sketch(a), sh.parity_sketch(b)) <= gap
    assert (100 * both >= 75 * (both + gap)) == (gap <= sh.most_difference(len(a), len(b), 75, 100))
    if 100 * both >= 75 * (both + gap):
        sig = [np.concatenate(sh.lane_signatures(x, sh.mix(x), 75, 100)) for x in (a, b)]
        assert np.intersect1d(*sig).size


def test_components_match_brute_force(spark):
    rows = variants(1)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jj.similarity_components(docs).collect()}
    assert got == brute_components(rows)
    kept = {r.doc_id for r in jj.one_of_each(docs).collect()}
    assert kept == {i for i, (_, c) in got.items() if i == c}


def test_odd_documents(odd_docs, no_docs):
    got = sorted((r.doc_id is None, r.doc_id, r.n_shingles, r.component_id) for r in jj.similarity_components(odd_docs).collect())
    assert len(got) == 11
    by_id = {i: (n, c) for _, i, n, c in got}
    assert by_id[1] == by_id[3] == (6, 1) and by_id[7] == by_id[9] == (1, 7)
    assert by_id[2] == (0, 2) and by_id[5] == (0, 5) and by_id[6] == (0, 6) and by_id[None] == (1, None)
    assert jj.similarity_components(no_docs).count() == 0
    assert jj.one_of_each(odd_docs).columns == odd_docs.columns


def test_near_pairs_cover_blocks():
    rng = np.random.default_rng(3)
    base = rng.integers(0, 1 << 63, 80).astype(np.uint64) * np.uint64(2)
    sets = [np.unique(np.concatenate((np.delete(base, k), rng.integers(0, 1 << 63, 1).astype(np.uint64)))) for k in range(20)]
    node, size = np.arange(20), np.array([len(s) for s in sets])
    sketch = jj._words_of(pa.array([sh.parity_sketch(s) for s in sets]))
    one, alone = np.ones(20, int), np.arange(20)
    every = jj.near_pairs(one, node, size, alone, sketch, 75, 100)
    assert len(every[0]) == 190
    assert all(g == sh.sketch_distance(sh.parity_sketch(sets[a]), sh.parity_sketch(sets[b])) for a, b, g in zip(*every))
    across = jj.near_pairs(one, node, size, node % 2, sketch, 75, 100)
    assert all((a + b) % 2 for a, b in zip(*across[:2])) and len(across[0]) == 100
    a, b = jj.joining_links(one, node, alone, sets, 75, 100)
    assert len(a) == 19  # links that join, not all pairs
    apart = np.repeat([0, 1], 10)
    assert len(jj.joining_links(one, apart, alone, sets, 75, 100)[0]) == 1
    halves = np.repeat([1, 2], 10)
    assert len(jj.joining_links(halves, node, alone, sets, 75, 100)[0]) == 18  # each group for itself
    far = [np.sort(rng.integers(0, 1 << 63, 80).astype(np.uint64)) for _ in range(5)]
    assert [len(x) for x in jj.joining_links(np.ones(5), np.arange(5), np.arange(5), far, 75, 100)] == [0, 0]


def test_sketches_of_other_lengths_are_folded():
    rng = np.random.default_rng(4)
    sets = [np.unique(rng.integers(0, 1 << 63, k).astype(np.uint64)) for k in (250, 257, 300, 64, 65, 80)]
    sketch = [sh.parity_sketch(s) for s in sets]
    p, q = np.array([0, 0, 1, 3, 3, 4]), np.array([1, 2, 2, 4, 5, 5])
    assert jj._distances(*jj._words_of(pa.array(sketch)), p, q).tolist() == [sh.sketch_distance(sketch[a], sketch[b]) for a, b in zip(p, q)]


def test_small_blocks_lose_no_link(spark, monkeypatch):
    """A group whose hub links with few: the others' links are found block by block."""
    monkeypatch.setattr(jj, "BLOCK", 3)
    rng = random.Random(11)
    passage = " ".join(f"p{k}" for k in range(70))
    rows = []
    for g in range(14):  # every text shares most of the passage; pairs within a family link, families do not
        own = [f"f{g}w{k}" for k in range(28)]
        for _ in range(4):
            words = list(own)
            words[rng.randrange(28)] = f"x{rng.random()}"
            rows.append((len(rows), passage + " " + " ".join(words)))
    rng.shuffle(rows)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jj.similarity_components(docs).collect()}
    assert got == brute_components(rows)


def test_hot_classes_are_broadcast(spark, monkeypatch):
    monkeypatch.setattr(jj, "HOT_SHARE", 3)
    rows = [(k, "one two three four five six" if k % 3 else f"text number {k % 7} of few words here") for k in range(900)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jj.similarity_components(docs).collect()}
    assert got == brute_components(rows)


def test_long_path_settles(spark):
    links = spark.createDataFrame([(k, k + 1) for k in range(40)] + [(100, 101)], "a long, b long")
    assert {r.label for r in jj.components(links).where("node < 50").collect()} == {0}


def test_paths_in_any_order_settle(spark):
    shuffled = list(range(1000, 1400))
    random.Random(7).shuffle(shuffled)
    falling = [0, *range(299, 0, -1)]
    links = [pair for path in (shuffled, falling) for pair in zip(path, path[1:])]
    got = jj.components(spark.createDataFrame(links, "a long, b long")).collect()
    assert len(got) == 700 and all(r.label == (0 if r.node < 1000 else 1000) for r in got)
