"""Byte strings in batches: cutting, hashing and a bounded, exact memory of what was computed for them, as numpy operations.

Python workers outlive tasks and serve all operators in turn, so a process keeps such memories for one operator at a time.
"""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable
from typing import Any

import numpy as np
import pyarrow as pa

#: Bytes of the longest string that is remembered.
LONGEST = 32
SLOTS = 1 << 21
_SPREAD = np.uint64(0x9E3779B97F4A7C15)
_MIX = np.uint64(0xBF58476D1CE4E5B9)
_KEEP = np.array([(1 << 8 * n) - 1 for n in range(9)], np.uint64)  # the first n bytes of eight
_kept: dict[str, Any] = {}
try:
    _trim = ctypes.CDLL(None).malloc_trim
except (AttributeError, OSError, TypeError):  # only glibc has it
    _trim = None


def give_back() -> None:
    """Memory that is free in this process goes back to the system, which allocators don't do by themselves."""
    pa.default_memory_pool().release_unused()
    if _trim:
        _trim(0)


def keep_only(owner: str | None = None) -> None:
    """An operator begins: what this process keeps for others goes, and all of it if the operator keeps nothing."""
    others = [o for o in _kept if o != owner]
    if others:
        for o in others:
            del _kept[o]
        gc.collect()  # memories and their owners hold each other
        give_back()


def kept(owner: str, make: Callable[[], Any]) -> Any:
    """What this process keeps for the operator, made at first; what it keeps for others goes."""
    if owner not in _kept:
        keep_only(owner)
        _kept[owner] = make()
    return _kept[owner]


class Batch:
    """Texts laid end to end: bytes, and the numbers of eight bytes from every place."""

    def __init__(self, texts: list[str]):
        raws = [t.encode() for t in texts]
        self.sizes = np.array([len(r) for r in raws], np.int64)
        self.total = int(self.sizes.sum())
        self.data = b"".join([*raws, bytes(16)])
        self.raw = np.frombuffer(self.data, np.uint8, self.total)
        self.eight = np.ndarray((self.total + 8,), "<u8", self.data, strides=(1,))
        self.ends = np.cumsum(self.sizes)
        self.firsts = self.ends - self.sizes

    def text_at(self, place: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.ends, place, side="right")

    def numbers(self, starts: np.ndarray, lengths: np.ndarray):
        """(strings that are so long, the next eight bytes of each), until none is."""
        some = np.arange(len(starts))
        k = 0
        while len(some):
            yield some, self.eight[starts[some] + 8 * k] & _KEEP[np.minimum(lengths[some] - 8 * k, 8)]
            k += 1
            some = some[lengths[some] > 8 * k]


def hashes(batch: Batch, starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """64-bit hashes of strings of a batch, of one byte at least each; never 0."""
    keys = lengths.astype(np.uint64) * _SPREAD
    with np.errstate(over="ignore"):
        for some, word in batch.numbers(starts, lengths):
            x = (keys[some] ^ word) * _MIX
            keys[some] = (x ^ (x >> np.uint64(31))) * _SPREAD
    return (keys ^ (keys >> np.uint64(29))) | np.uint64(1)


def grown(x: np.ndarray, rows: int) -> np.ndarray:
    """x with room for so many rows at least."""
    while rows > len(x):
        x = np.concatenate([x, np.zeros_like(x)])
    return x


class ByteMemory:
    """Places of the strings met so far; what is known of a place is the owner's.

    learn(strings) computes the next places' facts; keep(places) cuts the facts down to these places, and over() says that they have
    grown too large. A hash finds a place, and there all bytes are compared, so nothing is ever mistaken. Strings over LONGEST
    bytes, and other strings of a hash that is taken, get a new place each time. Beyond `most` places, only
    those met again since the last time are kept, or none if these are more than half.
    """

    def __init__(self, most: int, learn: Callable[[list[bytes]], None], keep: Callable[[np.ndarray], None], over: Callable[[], bool] = lambda: False):
        self.most, self.learn, self.keep, self.over = most, learn, keep, over
        self.empty()

    def empty(self) -> None:
        self.slots, self.held = np.zeros(SLOTS, np.uint64), np.zeros(SLOTS, np.int32)
        self.count, rows = 0, 1 << 12
        self.lengths, self.keys, self.again = np.zeros(rows, np.int32), np.zeros(rows, np.uint64), np.zeros(rows, bool)
        self.eights = np.zeros((rows, LONGEST // 8), np.uint64)

    def _find(self, keys: np.ndarray) -> np.ndarray:
        """Place of each hash, -1 for those unknown: open addressing, all hashes in step."""
        out = np.full(len(keys), -1, np.int64)
        todo = np.arange(len(keys))
        at = (keys >> np.uint64(20)) & np.uint64(SLOTS - 1)
        while len(todo):
            there = self.slots[at]
            hit = there == keys[todo]
            out[todo[hit]] = self.held[at[hit]]
            go = ~hit & (there != 0)
            todo, at = todo[go], (at[go] + np.uint64(1)) & np.uint64(SLOTS - 1)
        return out

    def _insert(self, keys: np.ndarray, places: np.ndarray) -> None:
        todo = np.arange(len(keys))
        at = (keys >> np.uint64(20)) & np.uint64(SLOTS - 1)
        while len(todo):
            free = self.slots[at] == 0
            self.slots[at[free]] = keys[todo[free]]
            mine = self.slots[at] == keys[todo]
            self.held[at[mine]] = places[todo[mine]]
            todo, at = todo[~mine], (at[~mine] + np.uint64(1)) & np.uint64(SLOTS - 1)

    def _add(self, keys: np.ndarray, lengths: np.ndarray, eights: np.ndarray) -> np.ndarray:
        n, after = self.count, self.count + len(keys)
        for name, new in (("lengths", lengths), ("keys", keys), ("eights", eights), ("again", False)):
            x = grown(getattr(self, name), after)
            x[n:after] = new
            setattr(self, name, x)
        self.count = after
        return np.arange(n, after)

    def _shrink(self) -> None:
        some = np.flatnonzero(self.again[: self.count])
        if len(some) > self.most // 2:
            some = some[:0]
        self.keep(some)
        if self.over():
            some = some[:0]
            self.keep(some)
        keys, lengths, eights = self.keys[some], self.lengths[some], self.eights[some]
        self.empty()
        self._insert(keys, self._add(keys, lengths, eights))

    def places(self, batch: Batch, starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """The place of every string."""
        if self.count > self.most or self.over():
            self._shrink()
        if not len(starts):
            return np.zeros(0, np.int64)
        short = np.flatnonzero(lengths <= LONGEST)
        keys = hashes(batch, starts[short], lengths[short])
        found = self._find(keys)
        self.again[found[found >= 0]] = True
        new = np.flatnonzero(found < 0)
        _, first = np.unique(keys[new], return_index=True)
        # where a batch has more strings than the slots are made for, its later ones get a place each time
        at = new[np.sort(first)[: max(0, SLOTS // 2 - self.count)]]
        if len(at):
            s, n = starts[short[at]], lengths[short[at]]
            eights = np.zeros((len(at), LONGEST // 8), np.uint64)
            for k, (some, word) in enumerate(batch.numbers(s, n)):
                eights[some, k] = word
            self.learn([batch.data[a : a + b] for a, b in zip(s.tolist(), n.tolist())])
            self._insert(keys[at], self._add(keys[at], n, eights))
            found[new] = self._find(keys[new])
        wrong = (found < 0) | (self.lengths[found] != lengths[short])
        for k, (some, word) in enumerate(batch.numbers(starts[short], lengths[short])):
            wrong[some] |= self.eights[found[some], k] != word
        place = np.full(len(starts), -1, np.int64)
        place[short[~wrong]] = found[~wrong]
        alone = np.flatnonzero(place < 0)
        if len(alone):
            s, n = starts[alone], lengths[alone]
            self.learn([batch.data[a : a + b] for a, b in zip(s.tolist(), n.tolist())])
            place[alone] = self._add(np.zeros(len(alone), np.uint64), n, np.zeros((len(alone), LONGEST // 8), np.uint64))
        return place
