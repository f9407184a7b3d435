"""N-gram Jaccard join by parity sketches: pigeonhole join per size band, Hamming check, exact check, components.

A set's parity sketch has a bit for every place of the 64-bit hash range; each
shingle flips the bit at its hash. A size band cuts the sketch into lanes; a
lane's word is the XOR of its set bits' codes. Sets at symmetric difference d
differ in at most d lanes, so similar sets agree in one of any d + 1 lanes that
both look at: the pigeonhole join is on lane words. Folded to a few bits a
shingle, the same sketch is stored, and its Hamming distance is at most d.

1. Each set gives lane signatures (``shingles.lane_signatures``); two similar
   sets share at least one. A map task gives a signature once and ties its
   further holders to the first one, so a signature has at most one row a batch.
2. Rows are sorted by signature; each holder is tied to the smallest one: a
   group of m sets gives m - 1 pairs, not m * m / 2.
3. Pairs pass if their sketches' Hamming distance allows it, then if the sets
   themselves meet the threshold. Links give components.
4. A group that still spans components may hide a link between two of its other
   members. There the members outside of the group's largest component are
   compared with all, block by block: first by sketches, which name the members
   that may have a partner, then by those members' sets, inside the task. A task
   gives only links that join what was apart, at most one a member; no pairs
   travel. So no link between sets of different components is lost.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progagg.llm import shingles as sh
from progagg.llm.common import forget, stored

NUM, DEN = 75, 100
#: Ids that may be broadcast to pick candidate texts; beyond it they are joined.
BROADCAST_IDS = 2_000_000
#: Members of a group that are compared with each other at once.
BLOCK = 512
#: Shingles of the sets that a task compares at once; large sets go in smaller blocks.
BLOCK_SHINGLES = 1_000_000
#: Classes of equal sets with a thousandth of all rows are broadcast (a thousand at most).
HOT_SHARE = 1000
GATHERED = 1 << 18  # sketch words that are compared at once
ROWS_OUT = 100_000
BYTES_IN = 3 << 20  # bytes of text whose signatures are held at once

_SETS = "doc_id long, n_shingles long, f1 long, f2 long, sketch binary"
_HOLDERS = "sig long, leader long, member long"


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))


def _fingerprint(h: np.ndarray) -> tuple[int, int]:
    """Two independent 64-bit sums of scrambled hashes: equal sets, equal values."""
    with np.errstate(over="ignore"):
        pair = np.array([sh.mix(h).sum(), sh.mix(h ^ np.uint64(0xA5A5A5A55A5A5A5A)).sum()], np.uint64)
    return tuple(pair.view(np.int64).tolist())


def set_table(docs: DataFrame, n_words: int = sh.WORDS) -> DataFrame:
    """doc_id, set size, fingerprint and parity sketch of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for whole in batches for part in sh.slices(whole, "text", BYTES_IN)):
            sets = sh.arrow_sets(b.column("text"), n_words)
            marks = [_fingerprint(h) for h in sets]
            sketch = [sh.parity_sketch(h) for h in sets]
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id").cast(pa.int64()), pa.array([len(h) for h in sets], pa.int64()), pa.array([m[0] for m in marks], pa.int64()),
                 pa.array([m[1] for m in marks], pa.int64()), pa.array(sketch, pa.binary())],
                names=["doc_id", "n_shingles", "f1", "f2", "sketch"],
            )

    return _texts(docs).mapInArrow(run, _SETS)


def _holder_rows(docs: DataFrame, num: int, den: int, n_words: int) -> DataFrame:
    """(sig, leader, null) once a batch for each signature; (sig, leader, member) for its further holders there."""

    def batch_rows(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        ids = b.column("doc_id").to_numpy(zero_copy_only=False)
        order = np.argsort(ids, kind="stable")
        sets = sh.arrow_sets(b.column("text"), n_words)
        seen, sigs, own = set(), [], []
        for k in order.tolist():
            h = sets[k]
            if not len(h) or (mark := (len(h), *_fingerprint(h))) in seen:
                continue  # equal sets meet by their fingerprint
            seen.add(mark)
            for s in sh.lane_signatures(h, sh.mix(h ^ np.uint64(0x5BD1E9955BD1E995)), num, den):
                sigs.append(s)
                own.append(np.full(len(s), ids[k], np.int64))
        if not sigs:
            return
        sig, own = np.concatenate(sigs).view(np.int64), np.concatenate(own)
        at = np.argsort(sig, kind="stable")  # holders of a signature stay in order of id
        sig, own = sig[at], own[at]
        first = np.ones(len(sig), bool)
        np.not_equal(sig[1:], sig[:-1], out=first[1:])
        leader = own[np.maximum.accumulate(np.where(first, np.arange(len(sig)), 0))]
        same = ~first & (own == leader)
        for a in range(0, len(sig), ROWS_OUT):
            cut = slice(a, a + ROWS_OUT)
            out = pa.RecordBatch.from_arrays([pa.array(sig[cut]), pa.array(leader[cut]), pa.array(own[cut], mask=first[cut])], names=["sig", "leader", "member"])
            yield out.filter(pa.array(~same[cut])) if same[cut].any() else out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for part in sh.slices(b, "text", BYTES_IN):
                yield from batch_rows(part)

    return _texts(docs).where("doc_id is not null").mapInArrow(run, _HOLDERS)


def _tied(holders: DataFrame) -> DataFrame:
    """Every holder of a shared signature tied to a leader; reads rows in order of signature, one batch at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last_sig = last_leader = None
        for b in batches:
            sig, leader = (b.column(c).to_numpy(zero_copy_only=False) for c in ("sig", "leader"))
            if not len(sig):
                continue
            tied = b.column("member").is_valid().to_numpy(zero_copy_only=False)
            first = np.ones(len(sig), bool)
            np.not_equal(sig[1:], sig[:-1], out=first[1:])
            first[0] = last_sig is None or sig[0] != last_sig
            top = leader[np.maximum.accumulate(np.where(first, np.arange(len(sig)), 0))]
            if not first[0]:
                top[: np.argmax(first) if first.any() else len(sig)] = last_leader
            last_sig, last_leader = sig[-1], top[-1]
            across = ~tied & (leader != top)
            members = np.where(tied, b.column("member").fill_null(0).to_numpy(zero_copy_only=False), leader)
            keep = tied | across
            yield pa.RecordBatch.from_arrays([pa.array(sig[keep]), pa.array(np.where(across, top, leader)[keep]), pa.array(members[keep])], names=["sig", "leader", "member"])

    return holders.repartition("sig").sortWithinPartitions("sig", "leader").mapInArrow(run, _HOLDERS)


def _picked(table: DataFrame, ids: DataFrame) -> DataFrame:
    """Rows of ``table`` whose doc_id is in ``ids``; broadcast only below a counted bound."""
    n = ids.count()
    return table.join(F.broadcast(ids) if n <= BROADCAST_IDS else ids, "doc_id", "left_semi")


def _sets_of(docs: DataFrame, ids: DataFrame, n_words: int) -> DataFrame:
    """(doc_id, own_set): the shingle sets of the rows with these ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for whole in batches for part in sh.slices(whole, "text", BYTES_IN)):
            found = sh.arrow_sets(b.column("text"), n_words)
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array([h.tobytes() for h in found], pa.binary())], names=["doc_id", "own_set"])

    return _picked(_texts(docs), ids).mapInArrow(run, "doc_id long, own_set binary")


def _allowed(num: int, den: int):
    """Keeps pairs whose sketches may belong to similar sets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            c = {k: b.column(k).to_pylist() for k in ("na", "nb", "sa", "sb")}
            keep = [min(x, y) * den >= max(x, y) * num and sh.sketch_distance(s, t) <= sh.most_difference(x, y, num, den) for x, y, s, t in zip(c["na"], c["nb"], c["sa"], c["sb"])]
            yield b.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return run


def _linked(docs: DataFrame, sets: DataFrame, pairs: DataFrame, num: int, den: int, n_words: int) -> DataFrame:
    """The pairs (a, b) of ids whose sets meet the threshold."""
    ids = lambda p: p.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    marks = _picked(sets.select("doc_id", "n_shingles", "sketch"), ids(pairs))
    side = lambda x: marks.select(F.col("doc_id").alias(x), F.col("n_shingles").alias(f"n{x}"), F.col("sketch").alias(f"s{x}"))
    allowed = stored(pairs.join(side("a"), "a").join(side("b"), "b").mapInArrow(_allowed(num, den), "a long, b long").distinct(), "allowed")

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = []
            for x, y in zip(b.column("xa").to_pylist(), b.column("xb").to_pylist()):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                both = sh.overlap(x, y)
                keep.append(both * den >= num * (len(x) + len(y) - both))
            yield b.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    members, leaders = (_sets_of(docs, allowed.select(F.col(c).alias("doc_id")).distinct(), n_words) for c in ("b", "a"))
    with_b = allowed.join(members.select(F.col("doc_id").alias("b"), F.col("own_set").alias("xb")), "b")
    with_a = with_b.join(leaders.select(F.col("doc_id").alias("a"), F.col("own_set").alias("xa")), "a")
    links = stored(with_a.mapInArrow(verify, "a long, b long").distinct(), "links")
    forget(allowed)
    return links


def components(links: DataFrame) -> DataFrame:
    """(node, label): the smallest node reachable over links (a, b); only nodes with links.

    Each round a node takes the least label among its neighbours and then that
    label's own label, and hands it to the node that was its label, so whole
    trees are hooked and rounds grow with the logarithm of a path's length.
    Labels only fall, and rounds go on until none moves; every round is
    written out.
    """
    edges = stored(links.select(F.col("a").alias("u"), F.col("b").alias("v")).union(links.select("b", "a")).distinct(), "edges")
    labels = stored(edges.groupBy(F.col("u").alias("node")).agg(F.least(F.col("node"), F.min("v")).alias("label")), "labels")
    while True:
        near = edges.join(labels.select(F.col("node").alias("v"), "label"), "v").groupBy(F.col("u").alias("node")).agg(F.min("label").alias("near"))
        low = labels.join(near, "node").select("node", F.col("label").alias("old"), F.least("label", "near").alias("low"))
        jump = labels.select(F.col("node").alias("low"), F.col("label").alias("further"))
        jumped = stored(low.join(jump, "low", "left").select("node", "old", F.least("low", F.coalesce("further", "low")).alias("label")), "jumped")
        if jumped.where("label <> old").limit(1).count() == 0:
            forget(edges, jumped)
            return labels  # nothing to hand on either
        handed = jumped.where("label < old").groupBy(F.col("old").alias("node")).agg(F.min("label").alias("handed"))
        before = labels
        labels = stored(jumped.join(handed, "node", "left").select("node", F.least("label", "handed").alias("label")), "labels")
        forget(before, jumped)


def _classes(sets: DataFrame) -> DataFrame:
    """(doc_id, rep, n_shingles): the smallest id with an equal set, of every row with a set and an id.

    The few classes that hold a large share of the rows are broadcast, so none meets in one task.
    """
    keys = ["n_shingles", "f1", "f2"]
    keyed = sets.where("n_shingles > 0 and doc_id is not null").select("doc_id", *keys)
    classes = stored(keyed.groupBy(*keys).agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies")), "classes")
    total = classes.agg(F.coalesce(F.sum("copies"), F.lit(0))).head()[0]
    hot = F.col("copies") * HOT_SHARE >= max(total, HOT_SHARE * 100)
    marked = keyed.join(F.broadcast(classes.where(hot).select(*keys, F.col("rep").alias("hot_rep"))), keys, "left")
    seldom = marked.where("hot_rep is null").join(classes.where(~hot), keys).select("doc_id", "rep", "n_shingles")
    often = marked.where("hot_rep is not null").select("doc_id", F.col("hot_rep").alias("rep"), "n_shingles")
    reps = stored(seldom.unionByName(often).distinct(), "reps")
    forget(classes)
    return reps


def _open_groups(tied: DataFrame, reps: DataFrame, failed: DataFrame) -> DataFrame:
    """(sig, node, n_shingles): members, as class representatives, of the groups of three or more in which a pair failed."""
    open_sigs = tied.join(failed, ["leader", "member"]).select("sig").distinct()
    big = tied.join(open_sigs, "sig", "left_semi").groupBy("sig").count().where("count > 1").select("sig")
    held = tied.join(big, "sig", "left_semi")
    nodes = held.select("sig", F.explode(F.array("leader", "member")).alias("doc_id")).distinct()
    nodes = nodes.join(reps, "doc_id").select("sig", F.col("rep").alias("node"), "n_shingles").distinct()
    # groups with the same members are compared once
    shape = nodes.groupBy("sig").agg(F.count(F.lit(1)).alias("m"), F.bit_xor(F.xxhash64("node")).alias("x"), F.sum(F.shiftright(F.xxhash64("node", F.lit(1)), 24)).alias("y"))
    return nodes.join(shape.where("m > 1").groupBy("m", "x", "y").agg(F.min("sig").alias("sig")).select("sig"), "sig", "left_semi")


def _dealt(groups: DataFrame, labels: DataFrame) -> DataFrame:
    """(sig, i, j, own, node, label, n_shingles): members dealt to the comparisons of two blocks.

    Of a group that spans components and is larger than a block, the members
    outside of its largest component are cut into blocks 0, 1, ..; that
    component's members into blocks -1, -2, ..: they are compared with the
    others, not with each other. Blocks are by id hash, and smaller for larger
    sets, so no comparison holds a whole large group. Other groups are block 0.
    """
    members = groups.join(labels, "node", "left").select("sig", "node", "n_shingles", F.coalesce("label", "node").alias("label"))
    parts = members.groupBy("sig", "label").agg(F.count(F.lit(1)).alias("m"), F.max("n_shingles").alias("size"))
    span = parts.groupBy("sig").agg(
        F.max(F.struct("m", (-F.col("label")).alias("low"))).alias("top"), F.sum("m").alias("m"), F.max("size").alias("size"), F.count(F.lit(1)).alias("parts")
    ).where("parts > 1")
    block = F.greatest(F.lit(1), F.least(F.lit(BLOCK), F.floor(F.lit(BLOCK_SHINGLES) / F.col("size"))))
    small = F.col("m") <= block
    span = span.select(
        "sig", F.when(~small, -F.col("top.low")).alias("main"),
        F.when(small, 1).otherwise(F.ceil((F.col("m") - F.col("top.m")) / block)).cast("int").alias("few"), F.when(small, 0).otherwise(F.ceil(F.col("top.m") / block)).cast("int").alias("many"),
    )
    both = members.join(span, "sig")
    inside = F.col("label").eqNullSafe(F.col("main"))
    own = F.when(inside, -1 - F.pmod(F.xxhash64("node"), F.col("many"))).otherwise(F.pmod(F.xxhash64("node"), F.col("few"))).cast("int")
    outside = F.sequence(F.lit(0), F.col("few") - 1)
    others = F.when(inside | (F.col("many") == 0), outside).otherwise(F.concat(outside, F.sequence(-F.col("many"), F.lit(-1))))
    spread = both.select("sig", "node", "label", "n_shingles", own.alias("own"), F.explode(others).alias("other"))
    return spread.select("sig", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "node", "label", "n_shingles")


_NEAR = "sig long, i int, j int, own int, node long, label long"


def _whole_groups(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """Rows in order of (sig, i, j) as tables of whole groups, with the number of each row's group; holds a batch and a group."""
    left = None
    for b in batches:
        new = pa.Table.from_batches([b])
        left = new if left is None else pa.concat_tables([left, new])
        keys = [left.column(c).to_numpy() for c in ("sig", "i", "j")]
        first = np.append(True, np.any([k[1:] != k[:-1] for k in keys], axis=0)) if left.num_rows else np.empty(0, bool)
        cut = int(np.flatnonzero(first)[-1]) if left.num_rows else 0
        if cut:
            yield left.slice(0, cut), np.cumsum(first[:cut])
            left = left.slice(cut)
    if left is not None and left.num_rows:
        yield left, np.ones(left.num_rows, np.int64)


def _by_group(rows: DataFrame) -> DataFrame:
    return rows.repartition("sig", "i", "j").sortWithinPartitions("sig", "i", "j")


def _distinct_comparisons(members: DataFrame) -> DataFrame:
    """The members of one comparison of each make: groups that hold the same near members are checked once."""
    by = ["sig", "i", "j"]
    side = F.col("own") == F.col("i")
    make = members.groupBy(*by).agg(
        F.count(F.lit(1)).alias("m"), F.bit_xor(F.xxhash64("node", side)).alias("x"), F.sum(F.shiftright(F.xxhash64("node", side, F.lit(1)), 24)).alias("y")
    )
    kept = make.groupBy("m", "x", "y", (F.col("i") == F.col("j")).alias("same")).agg(F.min(F.struct(*by)).alias("one")).select("one.*")
    return members.join(kept, by, "left_semi")


def _group_links(docs: DataFrame, groups: DataFrame, labels: DataFrame, sets: DataFrame, num: int, den: int, n_words: int) -> DataFrame:
    """Links (a, b) between different components inside the groups, at most one a member and block comparison."""
    dealt = stored(_dealt(groups, labels), "dealt")
    marks = _picked(sets.select("doc_id", "n_shingles", "sketch"), dealt.select(F.col("node").alias("doc_id")).distinct()).select(F.col("doc_id").alias("node"), "n_shingles", "sketch")

    def near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, group in _whole_groups(batches):
            label, size, i, j, own = (part.column(c).to_numpy() for c in ("label", "n_shingles", "i", "j", "own"))
            x, y, _ = near_pairs(group, label, size, np.where(i == j, np.arange(len(own)), own), _words_of(part.column("sketch")), num, den)
            keep = np.zeros(len(label), bool)
            keep[x] = keep[y] = True
            yield from part.select(["sig", "i", "j", "own", "node", "label"]).filter(pa.array(keep)).to_batches()

    near_members = stored(_by_group(dealt.join(marks, ["node", "n_shingles"])).mapInArrow(near, _NEAR), "near")
    checked = stored(_distinct_comparisons(near_members), "checked")
    own = _sets_of(docs, checked.select(F.col("node").alias("doc_id")).distinct(), n_words).select(F.col("doc_id").alias("node"), "own_set")

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, group in _whole_groups(batches):
            node, label, i, j, own = (part.column(c).to_numpy() for c in ("node", "label", "i", "j", "own"))
            a, b = joining_links(group, label, np.where(i == j, np.arange(len(own)), own), [np.frombuffer(x, np.uint64) for x in part.column("own_set").to_pylist()], num, den)
            a, b = node[a], node[b]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b), pa.int64()), pa.array(np.maximum(a, b), pa.int64())], names=["a", "b"])

    links = stored(_by_group(checked.join(own, "node")).mapInArrow(verify, "a long, b long").distinct(), "links")
    forget(dealt, near_members, checked)
    return links


def _words_of(column) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(words end to end, first, number) of the 64-bit words of a binary column of sketches."""
    sketches = column.to_pylist()
    number = np.array([len(s) // 8 for s in sketches], np.int64)
    return np.frombuffer(b"".join(sketches), np.uint64), np.cumsum(number) - number, number


def near_pairs(group, label, size, block, sketches: tuple[np.ndarray, np.ndarray, np.ndarray], num: int, den: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows of the pairs of one group, different components and different blocks that the sketches allow, and their distances.

    Rows of a group lie together; those ``step`` places apart are looked at in one go.
    """
    words, first, number = sketches
    n = len(group)
    end = np.searchsorted(group, group, "right")
    found = []
    at, step = np.arange(n), 1
    while len(at := at[at + step < end[at]]):
        p, q = at, at + step
        small, large = np.minimum(size[p], size[q]), np.maximum(size[p], size[q])
        ok = (label[p] != label[q]) & (block[p] != block[q]) & (small * den >= large * num)
        p, q = p[ok], q[ok]
        p, q = np.where(number[p] <= number[q], p, q), np.where(number[p] <= number[q], q, p)
        if len(p):
            gap = _distances(words, first, number, p, q)
            ok = gap <= (size[p] + size[q]) * (den - num) // (den + num)
            found.append((p[ok], q[ok], gap[ok]))
        step += 1
    if not found:
        return (np.empty(0, np.int64),) * 3
    return tuple(np.concatenate(c) for c in zip(*found))


def _distances(words, first, number, p, q) -> np.ndarray:
    """Hamming distances of sketches, those of ``q`` folded onto the shorter ones of ``p``."""
    out = np.zeros(len(p), np.int64)
    for shape in np.unique(number[p] * (1 << 32) + number[q]).tolist():
        short, long = shape >> 32, shape & 0xFFFFFFFF
        own = np.flatnonzero((number[p] == short) & (number[q] == long))
        for lo in range(0, len(own), max(1, GATHERED // long)):
            part = own[lo : lo + max(1, GATHERED // long)]
            y = words[first[q[part]][:, None] + np.arange(long)]
            while y.shape[1] > short:
                half = y.shape[1] // 2
                y = y[:, :half] ^ y[:, half:]
            out[part] = np.bitwise_count(y ^ words[first[p[part]][:, None] + np.arange(short)]).sum(axis=1, dtype=np.int64)
    return out


def joining_links(group, label, block, sets: list[np.ndarray], num: int, den: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows of linked pairs that join components, in each group for itself; none within what is joined by then."""
    size = np.array([len(s) for s in sets], np.int64)
    x, y, gap = near_pairs(group, label, size, block, _words_of(pa.array([sh.parity_sketch(s) for s in sets], pa.binary())), num, den)
    parent: dict[tuple[int, int], tuple[int, int]] = {}

    def top(v: tuple[int, int]) -> tuple[int, int]:
        while (up := parent.get(v, v)) != v:
            parent[v] = v = parent.get(up, up)
        return v

    a, b = [], []
    for k in np.argsort(gap, kind="stable").tolist():  # the nearest first: they join most
        p, q = int(x[k]), int(y[k])
        u, v = top((int(group[p]), int(label[p]))), top((int(group[q]), int(label[q])))
        if u != v:
            both = sh.overlap(sets[p], sets[q])
            if both * den >= num * (len(sets[p]) + len(sets[q]) - both):
                parent[max(u, v)] = min(u, v)
                a.append(p)
                b.append(q)
    return np.array(a, np.int64), np.array(b, np.int64)


def similarity_components(docs: DataFrame, num: int = NUM, den: int = DEN, n_words: int = sh.WORDS) -> DataFrame:
    """doc_id, n_shingles and component_id of every row.

    Two rows link when ``den * |A and B| >= num * |A or B|`` for their sets of
    distinct word shingles. A text without words (null, empty, blank) has no
    shingles and links with nothing. Rows repeating an id count as one node
    with each of their sets. A null id links with nothing and has no component.
    An empty table gives an empty result; other columns are ignored. Shingles
    are compared by 64-bit hashes.
    """
    sets = stored(set_table(docs, n_words), "sets")
    reps = _classes(sets)
    tied = stored(_tied(_holder_rows(docs, num, den, n_words)), "tied")
    forget(tied.limit(0))  # its shuffle files

    raw = tied.select("leader", "member").distinct()
    mapped = raw.join(reps.select(F.col("doc_id").alias("leader"), F.col("rep").alias("ra")), "leader").join(reps.select(F.col("doc_id").alias("member"), F.col("rep").alias("rb")), "member")
    mapped = stored(mapped.select("leader", "member", F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b")).where("a <> b"), "pairs")
    found = _linked(docs, sets, mapped.select("a", "b").distinct(), num, den, n_words)
    # rows of one id with several sets hang together as well
    same_id = reps.groupBy("doc_id").agg(F.min("rep").alias("a"), F.max("rep").alias("b")).where("a <> b").select("a", "b")
    links = found.unionByName(same_id)
    labels = components(links)

    end = lambda x: labels.select(F.col("node").alias(x), F.col("label").alias(f"l{x}"))
    failed = mapped.join(end("a"), "a", "left").join(end("b"), "b", "left").where("coalesce(la, a) <> coalesce(lb, b)").select("leader", "member")
    groups = stored(_open_groups(tied, reps, failed), "open")
    forget(mapped, tied)
    more = _group_links(docs, groups, labels, sets, num, den, n_words)
    if more.limit(1).count():
        before, labels = labels, components(links.unionByName(more))
        forget(before)
    forget(groups, found, more)

    named = reps.groupBy("doc_id").agg(F.min("rep").alias("rep")).join(labels.select(F.col("node").alias("rep"), "label"), "rep", "left")
    named = named.select("doc_id", F.coalesce("label", "rep").alias("component_id"))
    rows = sets.select("doc_id", "n_shingles")
    return rows.join(named, "doc_id", "left").select("doc_id", "n_shingles", F.when(F.col("n_shingles") == 0, F.col("doc_id")).otherwise(F.coalesce("component_id", "doc_id")).alias("component_id"))


def one_of_each(docs: DataFrame, num: int = NUM, den: int = DEN, n_words: int = sh.WORDS) -> DataFrame:
    """The rows of ``docs`` with the smallest id of each component, all columns kept; rows with a null id stay."""
    found = similarity_components(docs, num, den, n_words)
    gone = stored(found.where("component_id <> doc_id").select("doc_id").distinct(), "copies")
    n = gone.count()
    return docs.join(F.broadcast(gone) if n <= BROADCAST_IDS else gone, "doc_id", "left_anti").select(*docs.columns)
