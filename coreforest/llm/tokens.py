"""Token ids of whole texts with a public byte-level vocabulary, many texts at a time.

The vocabulary's pattern never looks back, and always ends a piece before a space that a visible character follows, after
a run of letters, digits or marks, and after a lone line end between visible characters.  So a text can be cut there and its
chunks encoded apart by the `tokenizers` library.  Each distinct chunk of a slice is encoded once; chunks are told apart
by their bytes, never by a hash.  Texts that hold the special token's string go as they are.  A worker process has one encoder, which
remembers at most `limit` bytes of chunks, or those of one slice if they alone are more; when that is full, it keeps those that the slice at hand has.
It lives on between tasks; `forget` is for other operators whose tasks meet it in a worker that is used again.
"""

from __future__ import annotations

import os
import sys
from itertools import pairwise

import numpy as np
import pyarrow as pa

from coreforest.llm import vec

FOLDER = "/opt/tokenizers"
FILE = "byte_bpe_50k.json"
SPECIAL = "<|endoftext|>"
#: Bytes of remembered chunks in a worker, and what one chunk costs beside its own bytes and ids.
LIMIT, ENTRY = 64 << 20, 200
#: A chunk may start at a space unless one of these bytes follows it: ASCII white space, or the first byte of any other.
_NEXT = np.ones(256, dtype=bool)
_NEXT[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D, 0x1C, 0x1D, 0x1E, 0x1F, 0xC2, 0xE1, 0xE2, 0xE3]] = False
#: Kinds of bytes: 1 letter, 2 digit, 3 white space, 4 other visible ASCII, 0 all else.
_KIND = np.zeros(256, dtype=np.uint8)
for _c in range(128):
    _KIND[_c] = 1 if chr(_c).isalpha() else 2 if chr(_c).isdigit() else 3 if chr(_c).isspace() else 4 if 0x20 < _c < 0x7F else 0
#: Classes of bytes: their kind, but 5 a space, 6 a line end, 7 of kind 0 and not to follow a cut space.
_CLASS = _KIND.copy()
_CLASS[(_KIND == 0) & ~_NEXT] = 7
_CLASS[[0x20, 0x0A]] = 5, 6
#: What two bytes of classes 8 * a + b say: 1 cut before the first, 2 cut before the second, 4 a line end after a visible byte, 8 before one.
_PAIR = np.zeros(256, dtype=np.uint8)
for _a, _b in np.ndindex(8, 8):
    _k, _l = (3 if c in (5, 6) else c % 7 for c in (_a, _b))
    _PAIR[8 * _a + _b] = (
        (_a == 5 and _b in (0, 1, 2, 4))
        + 2 * (_k != _l and _l > 0 and (_k in (1, 2) or (_k == 4 and _l == 3)))
        + 4 * (_b == 6 and _k in (1, 2, 4))
        + 8 * (_a == 6 and _l in (1, 2, 4))
    )
_CLASS, _PAIR = _CLASS.tobytes(), _PAIR.tobytes()
#: Second bytes of chunks that start at a space, and ends of chunks that may stand between line ends.
_SECOND, _VISIBLE = frozenset(np.flatnonzero(_NEXT).tolist()), frozenset(np.flatnonzero(np.isin(_KIND, (1, 2, 4))).tolist())
_ENCODERS: dict[str, Encoder] = {}


def encoder(folder: str = FOLDER) -> Encoder:
    """This process's one encoder for the vocabulary in `folder`."""
    if folder not in _ENCODERS:
        _ENCODERS[folder] = Encoder(folder)
    return _ENCODERS[folder]


def forget() -> None:
    """Drops this process's encoders and gives back their memory; the next call of `encoder` reads the vocabulary again."""
    if _ENCODERS:
        _ENCODERS.clear()
        vec.give_back()


class Encoder:
    """`limit` bounds the bytes of remembered chunks; beyond it only those are kept that the slice at hand has."""

    def __init__(self, folder: str = FOLDER, limit: int = LIMIT):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
        from tokenizers import Tokenizer

        if folder not in sys.path:
            sys.path.append(folder)
        import _tokenizer_assets

        self.plain = Tokenizer.from_file(_tokenizer_assets.path(FILE))
        names = self.plain.get_vocab(with_added_tokens=True)
        self.width = np.zeros(max(names.values()) + 1, dtype=np.int64)  # a token's name has one character for each of its bytes
        for name, i in names.items():
            self.width[i] = len(name)
        self.limit = limit
        self.used = 0
        #: Each chunk's place, and the ids of all places one after the other.
        self.known: dict[bytes, int] = {}
        self.flat, self.edges = np.zeros(1 << 16, dtype="<u4"), np.zeros(1 << 14, dtype=np.int64)

    def _add(self, chunks: list[bytes], ids: np.ndarray, counts: np.ndarray) -> None:
        """Remembers chunks by their ids, one after the other, and their numbers of ids."""
        n, at = len(self.known), int(self.edges[len(self.known)])
        while at + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        while n + len(chunks) >= len(self.edges):
            self.edges = np.concatenate([self.edges, np.zeros_like(self.edges)])
        self.flat[at : at + len(ids)] = ids
        self.edges[n + 1 : n + 1 + len(chunks)] = at + np.cumsum(counts)
        self.known.update(zip(chunks, range(n, n + len(chunks)), strict=True))
        self.used += sum(map(len, chunks)) + 4 * len(ids) + ENTRY * len(chunks)

    def _keep(self, chunks: list[bytes], places: np.ndarray) -> None:
        """Forgets all but these chunks, which take the places from 0."""
        ids, edges = self._gather(places)
        self.known, self.used = {}, 0
        self.flat, self.edges = np.zeros(1 << 16, dtype="<u4"), np.zeros(1 << 14, dtype=np.int64)
        self._add(chunks, ids, np.diff(edges))

    def _gather(self, places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of places, one after the other, and the n + 1 offsets."""
        if not len(places):
            return np.zeros(0, "<u4"), np.zeros(1, np.int64)
        n = len(self.known)
        own = pa.Array.from_buffers(pa.large_binary(), n, [None, pa.py_buffer(self.edges[: n + 1] * 4), pa.py_buffer(self.flat)])
        _, off, data = own.take(pa.array(places)).buffers()
        off = np.frombuffer(off, dtype=np.int64)[: len(places) + 1] // 4
        return np.frombuffer(data, dtype="<u4")[: off[-1]], off

    def _joined(self, part: list[bytes], between: bytes) -> tuple[np.ndarray, np.ndarray]:
        """The ids of chunks and their numbers, from one text of them with `between` (one token or none) between any two."""
        got = np.array(self.plain.encode_batch_fast([between.join(part).decode("utf-8")], add_special_tokens=False)[0].ids, dtype="<u4")
        upto, bounds = np.cumsum(self.width[got]), np.cumsum([len(c) + len(between) for c in part]) - len(between)
        ends = np.searchsorted(upto, bounds) + 1
        if (upto[ends - 1] != bounds).any():
            raise AssertionError("a token crosses two chunks")
        if between:
            if (self.width[got[ends[:-1]]] != len(between)).any():
                raise AssertionError("a token crosses two chunks")
            got = np.delete(got, ends[:-1])
            ends = ends - np.arange(len(ends))
        return got, np.diff(ends, prepend=0)

    def _learn(self, new: list[bytes]) -> None:
        """Encodes and remembers chunks; those that are cut apart again wherever they meet, or at line ends, go as one text."""
        spaced, visible, rest = [], [], []
        for c in new:
            if c[0] == 0x20 and len(c) > 1 and c[1] in _SECOND:
                spaced.append(c)
            elif c[0] in _VISIBLE and c[-1] in _VISIBLE:
                visible.append(c)
            else:
                rest.append(c)
        for group, between in ((spaced, b""), (visible, b"\n")):
            for at in range(0, len(group), 1024):
                part = group[at : at + 1024]
                self._add(part, *self._joined(part, between))
        for at in range(0, len(rest), 1024):
            part = rest[at : at + 1024]
            got = [e.ids for e in self.plain.encode_batch_fast([c.decode("utf-8") for c in part], add_special_tokens=False)]
            self._add(part, np.array([i for ids in got for i in ids], dtype="<u4"), np.array([len(ids) for ids in got]))

    def _places(self, chunks: list[bytes]) -> np.ndarray:
        """The place of each distinct chunk."""
        known = self.known.get
        places = np.array([known(c, -1) for c in chunks], dtype=np.int64)
        there, missing = np.flatnonzero(places >= 0), np.flatnonzero(places < 0)
        new = [chunks[i] for i in missing.tolist()]
        if self.used + sum(map(len, new)) + ENTRY * len(new) > self.limit:
            self._keep([chunks[i] for i in there.tolist()], places[there])
            places[there] = np.arange(len(there))
        self._learn(new)
        places[missing] = [self.known[c] for c in new]
        return places

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids (uint32) of the texts, one text after the other, and the n + 1 offsets; a null is an empty text."""
        raw, off = vec.text_bytes(texts)
        if not len(raw):
            return np.zeros(0, np.uint32), np.zeros(len(off), np.int64)
        whole = raw.tobytes()
        kind = np.frombuffer(whole.translate(_CLASS), dtype=np.uint8)
        pair = np.frombuffer((kind[:-1] * 8 + kind[1:]).tobytes().translate(_PAIR), dtype=np.uint8)
        cut = np.zeros(len(raw), dtype=bool)
        cut[:-1] = (pair & 1) != 0
        cut[1:] |= (pair & 2) != 0
        cut[2:] |= ((pair[:-1] & 4) != 0) & ((pair[1:] & 8) != 0)
        inner = off[1:-1][(off[1:-1] > 0) & (off[1:-1] < len(raw))]
        cut[inner - 1] = False  # what follows a text's last byte is another text
        cut[off[:-1][off[:-1] < len(raw)]] = True
        starts = np.flatnonzero(cut)
        edges = pa.py_buffer(np.append(starts, len(raw)))
        chunks = pa.Array.from_buffers(pa.large_binary(), len(starts), [None, edges, pa.py_buffer(whole)]).dictionary_encode()
        data, bounds = (x.tolist() if k else x.tobytes() for k, x in enumerate(vec.text_bytes(chunks.dictionary)))
        distinct = [data[a:b] for a, b in pairwise(bounds)]
        out, ends = self._gather(self._places(distinct)[chunks.indices.to_numpy()])
        offsets = ends[np.searchsorted(starts, off)]
        return self._special(texts, out, offsets) if SPECIAL.encode() in whole else (out, offsets)

    def _special(self, texts: pa.Array, ids: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        parts = [ids[a:b] for a, b in zip(offsets[:-1], offsets[1:], strict=True)]
        for i, t in enumerate(texts.to_pylist()):
            if t and SPECIAL in t:
                parts[i] = np.array(self.plain.encode(t, add_special_tokens=False).ids, dtype="<u4")
        return np.concatenate(parts), np.concatenate([[0], np.cumsum([len(p) for p in parts])])
