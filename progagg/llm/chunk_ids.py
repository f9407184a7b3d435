"""Token ids of text chunks in arrays: equal chunks are encoded once, a bounded number of them is kept."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

from progagg.llm.shingles import mix


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def text_of(code: np.ndarray) -> str:
    return code.astype("<u4").tobytes().decode("utf-32-le", "surrogatepass")


def ranges(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Places start .. start + size - 1 of each range, end to end."""
    return np.repeat(start - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))


class ChunkIds:
    """Keeps the ids of up to ``room`` chunks of at most ``longest`` characters, told apart by 64-bit hashes."""

    def __init__(self, room: int, longest: int):
        self.room, self.longest = room, longest
        self.place = mix(np.arange(1, longest + 2, dtype=np.uint64)) | np.uint64(1)
        #: hashes of the kept chunks in order, and each one's number; ids end to end and sizes by number
        self.marks, self.number = np.empty(0, np.uint64), np.empty(0, np.int64)
        self.flat, self.sizes = np.empty(0, np.int32), np.empty(0, np.int32)

    def _hashes(self, code: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        place = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
        own = code if len(place) == len(code) else code[ranges(start, size)]
        with np.errstate(over="ignore"):
            sums = np.add.reduceat((own + np.uint64(1)) * self.place[np.minimum(place, self.longest)], np.cumsum(size) - size)
            return mix(sums ^ mix(size.astype(np.uint64)))

    def ids(self, code: np.ndarray, start: np.ndarray, size: np.ndarray, make: Callable) -> tuple[np.ndarray, np.ndarray]:
        """(ids end to end, number of ids) of the chunks, each not empty, that lie at these places of ``code``.

        ``make`` gives the same for the characters end to end and the sizes of
        distinct chunks that are not kept.
        """
        if not len(start):
            return np.empty(0, np.int32), np.empty(0, np.int64)
        short, long = np.flatnonzero(size <= self.longest), np.flatnonzero(size > self.longest)
        marks, seen, same = np.unique(self._hashes(code, start, size)[short], return_index=True, return_inverse=True)
        at = np.minimum(np.searchsorted(self.marks, marks), max(len(self.marks) - 1, 0))
        old = self.marks[at] == marks if len(self.marks) else np.zeros(len(marks), bool)
        n = len(self.sizes)
        number = np.empty(len(marks), np.int64)
        number[old] = self.number[at[old]]
        number[~old] = np.arange(n, n + int((~old).sum()))
        new = np.concatenate((short[seen[~old]], long))
        new_flat, new_sizes = make(code[ranges(start[new], size[new])], size[new])
        flat, sizes = np.concatenate((self.flat, new_flat)), np.concatenate((self.sizes, new_sizes)).astype(np.int64)
        own = np.empty(len(start), np.int64)
        own[short], own[long] = number[same], np.arange(len(sizes) - len(long), len(sizes))
        self._keep(marks[~old], flat, sizes)
        count = sizes[own]
        return flat[ranges((np.cumsum(sizes) - sizes)[own], count)], count

    def _keep(self, marks: np.ndarray, flat: np.ndarray, sizes: np.ndarray) -> None:
        """Keep the new chunks with these hashes, numbered on from the kept ones, as far as there is room."""
        n = len(self.sizes)
        marks = marks[: max(0, self.room - n)]
        if len(marks):
            at = np.searchsorted(self.marks, marks)
            self.marks, self.number = np.insert(self.marks, at, marks), np.insert(self.number, at, np.arange(n, n + len(marks)))
            self.sizes = sizes[: n + len(marks)].astype(np.int32)
            self.flat = flat[: int(self.sizes.sum())].copy()
