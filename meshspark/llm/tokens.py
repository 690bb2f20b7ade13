"""Token ids of whole texts by a public byte-level BPE vocabulary.

The vocabulary's own splitting rule never joins what stands before a white space to it unless that is white space too, nor an ASCII
letter or digit to a full stop, comma or the like. Where all white space of a text is single spaces and line breaks between other
characters, the text is therefore cut before every space, around every line break and before such marks, and its ids are those of its
parts in a row. Parts repeat, so each process keeps the ids that the library's model gave for the parts met so far, in a memory that
compares all bytes; look-ups and the ids of a batch of texts are numpy operations. Texts with other white space go to the library whole.
"""

from __future__ import annotations

import os
from itertools import chain

import numpy as np

from meshspark.llm.memory import Batch, ByteMemory, grown, kept

VOCABULARY = "byte_bpe_50k.json"
#: Parts and ids that a process remembers, about: some 60 MB in all.
MEMORY, ID_MEMORY = 400_000, 3_000_000
#: Name under which a process keeps its encoders.
KEEPS = "token ids"


def _byte_names() -> dict[int, str]:
    """How byte-level vocabularies write each byte: visible Latin-1 characters as themselves, the others from 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {b: chr(b) for b in shown} | {b: chr(256 + i) for i, b in enumerate(hidden)}


BYTE_NAMES = _byte_names()
# bytes that may belong to white space other than space and line break: controls, and the first bytes of such characters
_ODD = np.zeros(256, bool)
_ODD[[9, 11, 12, 13, 28, 29, 30, 31]] = True
_LEAD = {0xC2: (0x85, 0xA0), 0xE1: (0x9A,), 0xE2: (0x80, 0x81), 0xE3: (0x80,)}
_MARK = np.zeros(256, bool)  # a part begins here after an ASCII letter or digit
_MARK[list(b".,;:!?")] = True
_PLAIN = np.zeros(256, bool)
_PLAIN[[*range(48, 58), *range(65, 91), *range(97, 123)]] = True


def odd_space(b: Batch) -> np.ndarray:
    """Places of bytes that may belong to white space other than space and line break."""
    odd = _ODD[b.raw]
    for lead, seconds in _LEAD.items():
        at = np.flatnonzero(b.raw[:-1] == lead)
        odd[at[np.isin(b.raw[at + 1], seconds)]] = True
    return odd


class PartEncoder:
    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True  # their strings in a text are ordinary text
        self.model, self.split = self.tokenizer.model, self.tokenizer.pre_tokenizer.pre_tokenize_str
        self.flat, self.used = np.zeros(1 << 16, np.uint32), 0
        self.starts, self.sizes, self.count = np.zeros(1 << 12, np.int64), np.zeros(1 << 12, np.int64), 0  # of the ids of each part
        self.memory = ByteMemory(MEMORY, self._learn, self._keep, lambda: self.used > ID_MEMORY)

    def _ids(self, part: bytes) -> list[int]:
        if part.isalpha():
            name = part.decode()
        elif part[1:].isalpha() and part[0] == 32:
            name = BYTE_NAMES[32] + part[1:].decode()
        else:
            text = part.decode()
            if not text.removeprefix(" ").isalpha():
                return [t.id for word, _ in self.split(text) for t in self.model.tokenize(word)]
            name = part.decode("latin-1").translate(BYTE_NAMES)
        return [t.id for t in self.model.tokenize(name)]

    def _store(self, ids: np.ndarray, sizes: np.ndarray) -> None:
        n, after = self.count, self.count + len(sizes)
        self.flat, self.starts, self.sizes = grown(self.flat, self.used + len(ids)), grown(self.starts, after), grown(self.sizes, after)
        self.flat[self.used : self.used + len(ids)] = ids
        self.starts[n:after] = self.used + np.cumsum(sizes) - sizes
        self.sizes[n:after] = sizes
        self.used += len(ids)
        self.count = after

    def _learn(self, parts: list[bytes]) -> None:
        got = [self._ids(p) for p in parts]
        self._store(np.fromiter(chain.from_iterable(got), np.uint32), np.array([len(x) for x in got], np.int64))

    def _of(self, places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of the parts in a row, how many each has)."""
        n = self.sizes[places]
        upto = np.cumsum(n)
        return self.flat[np.repeat(self.starts[places] - upto + n, n) + np.arange(upto[-1] if len(upto) else 0)], n

    def _keep(self, places: np.ndarray) -> None:
        ids, sizes = self._of(places)
        self.flat, self.used, self.count = np.zeros(1 << 16, np.uint32), 0, 0
        self.starts, self.sizes = np.zeros(1 << 12, np.int64), np.zeros(1 << 12, np.int64)
        self._store(ids, sizes)

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """uint32 ids of each text."""
        b = Batch(texts)
        raw, full = b.raw, b.sizes > 0
        # texts whose white space isn't all single spaces and line breaks inside
        space = (raw == 32) | (raw == 10)
        odd = odd_space(b)
        odd[:-1] |= space[:-1] & space[1:]
        odd[b.firsts[full]] |= space[b.firsts[full]]
        odd[b.ends[full] - 1] |= space[b.ends[full] - 1]
        whole = np.zeros(len(texts), bool)
        whole[b.text_at(np.flatnonzero(odd))] = True
        # the parts of the others
        start = np.zeros(b.total + 1, bool)
        start[:-1] = space
        start[1:][raw == 10] = True
        start[1:-1] |= _MARK[raw[1:]] & _PLAIN[raw[:-1]]
        start[b.firsts[full]] = True
        starts = np.flatnonzero(start[:-1])
        owner = b.text_at(starts)
        lengths = np.diff(np.append(starts, b.total))  # every text with bytes begins a part, so none goes over its end
        use = ~whole[owner]
        starts, owner, lengths = starts[use], owner[use], lengths[use]
        ids, n = self._of(self.memory.places(b, starts, lengths))
        bounds = np.append(0, np.cumsum(n))[np.searchsorted(owner, np.arange(len(texts) + 1))]
        out = [ids[x:y] for x, y in zip(bounds[:-1].tolist(), bounds[1:].tolist())]
        rest = np.flatnonzero(whole).tolist()
        for i, e in zip(rest, self.tokenizer.encode_batch_fast([texts[i] for i in rest], add_special_tokens=False) if rest else []):
            out[i] = np.array(e.ids, np.uint32)
        return out


def encoder(path: str | None = None) -> PartEncoder:
    path = path or default_path()
    loaded = kept(KEEPS, dict)
    if path not in loaded:
        loaded[path] = PartEncoder(path)
    return loaded[path]


def default_path() -> str:
    from meshspark import _tokenizer_assets

    return _tokenizer_assets.path(VOCABULARY)


def encode(texts: list[str | None], end_id: int, path: str | None = None) -> list[np.ndarray]:
    """uint32 ids of each text, the end id last; a null text is an empty one."""
    return [np.append(ids, np.uint32(end_id)) for ids in encoder(path).encode([t or "" for t in texts])]
