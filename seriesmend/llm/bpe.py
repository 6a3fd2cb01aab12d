"""Byte-pair encoding of many short pieces side by side.

All pieces of one length form a matrix of symbols beside a matrix of the ranks of neighbouring
pairs.  A round merges the best pair of every row (the leftmost of equal ones), so a row is
either finished or one symbol shorter, and joins the pieces that had this length from the start.
That is the order in which a model merges, so the ids are its ids (tests)."""

from __future__ import annotations

import unicodedata

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_NONE = np.int32(2**31 - 1)
_BITS = 18
_MULT = np.uint64(0x9E3779B97F4A7C15)
#: Bytes of the longest piece that goes through the matrices.
LONGEST = 64

#: The split that `latin_pieces` follows; the contractions are left to the pattern itself.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_LETTER, _NUMBER = 1, 2
_KIND = np.array([{"L": _LETTER, "N": _NUMBER}.get(unicodedata.category(chr(c))[0], 0) for c in range(256)], np.uint8)


def raw(values: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets (from 0) of an array of large strings or large binaries."""
    off = np.frombuffer(values.buffers()[1] or bytes(8), np.int64)[values.offset : values.offset + len(values) + 1]
    data = np.frombuffer(values.buffers()[2] or b"", np.uint8)[off[0] : off[-1]]
    return data, off - off[0]


def latin_pieces(words: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """Lower-cased pieces of Latin-1 words without apostrophes, and the word of each piece.

    Runs of letters, single numbers, runs of other characters."""
    data, off = raw(pc.utf8_lower(words))
    kind = _KIND[data]
    lead = np.flatnonzero(data >= 0xC0)
    kind[lead] = kind[lead + 1] = _KIND[(data[lead] & 3) << 6 | (data[lead + 1] & 63)]
    start = np.ones(len(data), bool)
    start[1:] = (kind[1:] != kind[:-1]) | (kind[1:] == _NUMBER)
    start[lead + 1] = False
    start[off[:-1]] = True
    at = np.flatnonzero(start)
    ends = np.append(at, len(data)).astype(np.int64)
    return pa.Array.from_buffers(pa.large_binary(), len(at), [None, pa.py_buffer(ends), pa.py_buffer(data)]), np.searchsorted(off, at, side="right") - 1


class Merges:
    """The merges of a byte-level model, in a table with open addressing."""

    def __init__(self, vocab: dict[str, int], merges: list, alphabet: list[str], suffix: str):
        self.inner, self.last = (np.array([vocab[c + s] for c in alphabet], np.int32) for s in ("", suffix))
        pairs = [m if isinstance(m, (list, tuple)) else m.split(" ") for m in merges]
        self.made = np.array([vocab[a + b] for a, b in pairs], np.int32)
        self.keys, self.ranks = np.full(1 << _BITS, -1, np.int64), np.zeros(1 << _BITS, np.int32)
        ranks = {(vocab[a] << 32) | vocab[b]: rank for rank, (a, b) in enumerate(pairs)}
        keys = np.fromiter(ranks, np.int64, len(ranks))
        for key, rank, slot in zip(keys.tolist(), ranks.values(), self._slot(keys).tolist(), strict=True):
            while self.keys[slot] >= 0:
                slot = (slot + 1) % (1 << _BITS)
            self.keys[slot], self.ranks[slot] = key, rank

    @classmethod
    def of(cls, spec: dict, alphabet: list[str]) -> Merges | None:
        """The merges of a tokenizer file; None where its model has more to it."""
        m = spec["model"]
        suffix = m.get("end_of_word_suffix") or ""
        plain = m.get("type") == "BPE" and not any(m.get(k) for k in ("dropout", "continuing_subword_prefix", "ignore_merges"))
        if not plain or len(m["merges"]) > 1 << (_BITS - 1) or any(c + s not in m["vocab"] for c in alphabet for s in ("", suffix)):
            return None
        return cls(m["vocab"], m["merges"], alphabet, suffix)

    @staticmethod
    def _slot(key: np.ndarray) -> np.ndarray:
        return ((key.view(np.uint64) * _MULT) >> np.uint64(64 - _BITS)).astype(np.int64)

    def rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Ranks of pairs of symbols."""
        key = (a.astype(np.int64) << 32) | b
        slot = self._slot(key)
        found = self.keys[slot]
        out = np.where(found == key, self.ranks[slot], _NONE)
        left = np.nonzero((found != key) & (found >= 0))
        key, slot = key[left], slot[left]
        while len(key):
            slot = (slot + 1) % (1 << _BITS)
            found = self.keys[slot]
            out[left] = np.where(found == key, self.ranks[slot], _NONE)
            on = (found != key) & (found >= 0)
            left, key, slot = tuple(x[on] for x in left), key[on], slot[on]
        return out

    def __call__(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all pieces in a row, and the number of ids of each; pieces of 1 to LONGEST bytes."""
        size = np.diff(off)
        symbols = self.inner[data]
        symbols[off[1:] - 1] = self.last[data[off[1:] - 1]]
        order = np.argsort(size, kind="stable")
        top = int(size.max()) if len(size) else 0
        cut = np.searchsorted(size[order], np.arange(top + 2))
        done, row, ids, ranks = [], np.zeros(0, np.int64), np.zeros((0, top), np.int32), np.zeros((0, max(top - 1, 0)), np.int32)
        for n in range(top, 0, -1):
            new = order[cut[n] : cut[n + 1]]
            if len(new):
                more = symbols[off[new][:, None] + np.arange(n)]
                row, ids, ranks = np.concatenate([row, new]), np.concatenate([ids, more]), np.concatenate([ranks, self.rank(more[:, :-1], more[:, 1:])])
            if n == 1 or not len(row):
                done.append((row, ids))
                row, ids, ranks = row[:0], np.zeros((0, max(n - 1, 0)), np.int32), np.zeros((0, max(n - 2, 0)), np.int32)
                continue
            at = ranks.argmin(axis=1)
            best = ranks[np.arange(len(row)), at]
            on = best < _NONE
            done.append((row[~on], ids[~on]))
            row, ids, ranks, at, best = row[on], ids[on], ranks[on], at[on], best[on]
            i = np.arange(len(row))
            ids[i, at] = self.made[best]
            stay = np.ones(ids.shape, bool)
            stay[i, at + 1] = False
            ids = ids[stay].reshape(len(row), n - 1)
            stay = np.ones(ranks.shape, bool)
            stay[i, at] = False
            ranks = ranks[stay].reshape(len(row), n - 2)
            for some, first in ((at > 0, at - 1), (at < n - 2, at)):
                i, j = np.flatnonzero(some), first[some]
                ranks[i, j] = self.rank(ids[i, j], ids[i, j + 1])
        count = np.zeros(len(size), np.int64)
        for r, block in done:
            count[r] = block.shape[1]
        begin, flat = np.cumsum(count) - count, np.zeros(int(count.sum()), np.uint32)
        for r, block in done:
            flat[begin[r][:, None] + np.arange(block.shape[1])] = block
        return flat, count
