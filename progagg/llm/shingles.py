"""Word shingle sets of whole texts as sorted 64-bit hashes, their parity sketches and lane signatures (NumPy)."""

from __future__ import annotations

import numpy as np

WORDS = 5
BLOCK_BYTES = 1 << 18  # bytes hashed at once: bounds memory for very long texts

_U = np.uint64
_rng = np.random.Generator(np.random.PCG64(20240229))
_BYTE = _rng.integers(0, 1 << 64, 256, dtype=_U)
_STEP = [_U(x) | _U(1) for x in _rng.integers(0, 1 << 64, WORDS, dtype=_U)]
_LANE, _BAND, _SHORT = [_U(x) | _U(1) for x in _rng.integers(0, 1 << 64, 3, dtype=_U)]
_BASE = _U(0x9E3779B97F4A7C15)
_INVERSE = _U(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_GAPS = np.zeros(256, bool)
_GAPS[[0x20, 9, 10, 11, 12, 13]] = True
_BYTE_LOW = _BYTE.copy()
_BYTE_LOW[65:91] = _BYTE[97:123]  # A-Z count as a-z


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


def _powers(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(n, base, _U)
    out[0] = 1
    return np.multiply.accumulate(out)


_UP = _powers(_BASE, BLOCK_BYTES + 1)
_DOWN = _powers(_INVERSE, BLOCK_BYTES + 1)


def _block_words(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(start, hash) of every word of at most BLOCK_BYTES bytes; a word is a run without white space."""
    gap = np.ones(len(data) + 2, bool)
    gap[1:-1] = _GAPS[data]
    edge = np.flatnonzero(gap[1:] != gap[:-1])
    start, end = edge[::2], edge[1::2]
    sums = np.zeros(len(data) + 1, _U)
    np.cumsum(_BYTE_LOW[data] * _UP[: len(data)], out=sums[1:])
    return start, mix((sums[end] - sums[start]) * _DOWN[start] + (end - start).astype(_U))


def words(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(start, hash) of every word of a byte array, block by block; a word longer than a block is hashed in parts."""
    if len(data) <= BLOCK_BYTES:
        return _block_words(data)
    starts, hashes, at, joined = [], [], 0, None
    while at < len(data):
        end = min(at + BLOCK_BYTES, len(data))
        if end < len(data):
            gaps = np.flatnonzero(_GAPS[data[at:end]])
            cut = end if not len(gaps) else at + int(gaps[-1]) + 1
        else:
            cut = end
        s, h = _block_words(data[at:cut])
        if joined is not None and len(s) and s[0] == 0:  # goes on with the word before
            hashes[-1][-1] = mix(hashes[-1][-1:] * _SHORT + h[:1])[0]
            s, h = s[1:], h[1:]
        starts.append(s + at)
        hashes.append(h)
        if not len(hashes[-1]) and len(hashes) > 1 and joined is not None:
            starts.pop()
            hashes.pop()
        joined = True if cut < len(data) and not _GAPS[data[cut - 1]] else None
        at = cut
    return np.concatenate(starts), np.concatenate(hashes)


def word_blocks(offsets: np.ndarray, data: np.ndarray):
    """(hashes, bounds) of consecutive texts' words; text k is data[offsets[k]:offsets[k + 1]], its words hashes[bounds[k]:bounds[k + 1]]."""
    k, n = 0, len(offsets) - 1
    while k < n:
        last = max(k + 1, int(np.searchsorted(offsets, offsets[k] + BLOCK_BYTES // 2, "right")) - 1)
        last = min(last, n)
        # texts are parted by a space, so no word crosses from one to the next
        size = offsets[k : last + 1] - offsets[k]
        own = np.full(int(size[-1]) + last - k, 32, np.uint8)
        at = size[:-1] + np.arange(last - k)
        for a, b, c in zip(at.tolist(), offsets[k:last].tolist(), offsets[k + 1 : last + 1].tolist()):
            own[a : a + c - b] = data[b:c]
        start, h = words(own)
        yield h, np.append(np.searchsorted(start, at), len(h)).tolist()
        k = last


def shingle_sets(offsets: np.ndarray, data: np.ndarray, n_words: int = WORDS) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text.

    Texts of fewer words have their whole sequence as one shingle; texts
    without words have none.
    """
    step = _STEP if n_words <= len(_STEP) else [*(mix(np.arange(1, n_words + 1, dtype=_U)) | _U(1))]
    out: list[np.ndarray] = []
    empty = np.empty(0, _U)
    for h, bound in word_blocks(offsets, data):
        wide = len(h) - n_words + 1
        if wide > 0:
            s = h[:wide] * step[0]
            for j in range(1, n_words):
                s += h[j : j + wide] * step[j]
            s = mix(s)
        for a, b in zip(bound[:-1], bound[1:]):
            if b - a >= n_words:
                own_set = np.sort(s[a : b - n_words + 1])
                new = np.ones(len(own_set), bool)
                np.not_equal(own_set[1:], own_set[:-1], out=new[1:])
                out.append(own_set[new])
            elif b > a:
                x = np.full(1, b - a, _U) * _SHORT
                for k_word in range(a, b):
                    x = mix(x * _BASE + h[k_word : k_word + 1])
                out.append(x)
            else:
                out.append(empty)
    return out


def arrow_buffers(column) -> tuple[np.ndarray, np.ndarray]:
    """(offsets, bytes) of an Arrow string column without nulls."""
    import pyarrow as pa

    column = column.cast(pa.large_string())
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    return off, np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)


def slices(batch, column: str, most: int):
    """Consecutive parts of an Arrow batch, of about ``most`` bytes of one string column without nulls; a longer text is a part of its own."""
    offsets, _ = arrow_buffers(batch.column(column))
    at, n = 0, batch.num_rows
    while at < n:
        end = min(n, max(at + 1, int(np.searchsorted(offsets, offsets[at] + most, "right")) - 1))
        yield batch.slice(at, end - at)
        at = end


def arrow_sets(column, n_words: int = WORDS) -> list[np.ndarray]:
    """Shingle sets of an Arrow string column without nulls."""
    return shingle_sets(*arrow_buffers(column), n_words)


def most_difference(a: int, b: int, num: int, den: int) -> int:
    """Largest symmetric difference of sets of sizes a and b whose similarity is at least num / den."""
    return (a + b) * (den - num) // (den + num)


def parity_sketch(h: np.ndarray) -> bytes:
    """One bit flipped by each shingle; 4 to 8 bits a shingle, a power of two, 64 at least."""
    bits = max(64, 4 << int(len(h) - 1).bit_length()) if len(h) else 64
    place = (mix(h) & _U(bits - 1)).astype(np.int64)
    return np.packbits((np.bincount(place, minlength=bits) & 1).astype(np.uint8), bitorder="little").tobytes()


def sketch_distance(a: bytes, b: bytes) -> int:
    """Hamming distance, the longer sketch folded onto the shorter; at most the symmetric difference."""
    if len(a) < len(b):
        a, b = b, a
    x = int.from_bytes(a, "little")
    size = 8 * len(a)
    while size > 8 * len(b):
        size //= 2
        x = (x >> size) ^ (x & ((1 << size) - 1))
    return (x ^ int.from_bytes(b, "little")).bit_count()


def lanes_of(high: int) -> int:
    """Number of lanes of the band of sizes (high / 2, high].

    As few as can be, for lanes of many shingles tell sets apart best, yet so
    many that a set rarely uses fewer lanes than two similar sets may differ in.
    """
    if high <= 64:
        return {1: 1, 2: 1, 4: 1024, 8: 32, 16: 16, 32: 32, 64: 32}[high]
    return 2 * high // 5 if high <= 256 else high // 3


def lane_signatures(h: np.ndarray, g: np.ndarray, num: int, den: int) -> list[np.ndarray]:
    """Signatures of one set, of which two similar sets share at least one.

    A band's lanes part the hash range; a lane's word is the XOR of its
    shingles' scrambled hashes ``g``. Sets at symmetric difference d differ in
    at most d lanes. Order all lane words in any fixed way: the first word that
    two sets have in common is among the first d + 1 of either, d being the
    most that any partner in the band allows. Words of many shingles come
    first, for chance and shared passages rarely make those equal. A set with
    fewer used lanes gives them all, and its unused ones among lanes 0 to d,
    where two such sets must agree somewhere.
    """
    size = len(h)
    top = size * den // num
    band = (size - 1).bit_length()
    out = []
    for i in (band, band + 1):
        high = 1 << i
        if i > band and top <= high // 2:
            break
        lanes = _U(lanes_of(high))
        d = most_difference(size, min(high, top), num, den)
        lane = ((h >> _U(32)) * lanes) >> _U(32)
        at = np.concatenate(([0], np.flatnonzero(lane[1:] != lane[:-1]) + 1))
        used = lane[at]
        word = np.bitwise_xor.reduceat(g, at)
        if len(at) > d:
            few = _U(255) - np.minimum(np.append(at[1:], size) - at, 255).astype(_U)
            first = np.argpartition((few << _U(56)) | (word >> _U(8)), d)[: d + 1]
            used, word = used[first], word[first]
        else:
            unused = np.setdiff1d(np.arange(d + 1, dtype=_U), used)
            used, word = np.concatenate((used, unused)), np.concatenate((word, np.zeros(len(unused), _U)))
        out.append(mix(word ^ mix(used * _LANE + np.full(1, i, _U) * _BAND)))
    return out


def overlap(a: np.ndarray, b: np.ndarray) -> int:
    both = np.sort(np.concatenate((a, b)))
    return int(np.count_nonzero(both[1:] == both[:-1]))
