"""Byte-pair merges of many parts at once: in each round every part makes its next merge, the leftmost of those of least rank."""

from __future__ import annotations

import numpy as np

#: Parts of more characters than this may take too many rounds; they are left to the library.
MOST = 64
#: Parts that are merged together; what is held meanwhile is about 60 bytes a byte of theirs.
BLOCK = 1 << 14
_SLOTS = 18
_ODD = np.uint64(0x9E3779B97F4A7C15)
#: No merge. Ranks are kept in the upper half of a number and positions in the lower one, so that a minimum finds the leftmost.
_NONE = np.int64((1 << 31) - 1) << 32


class Merges:
    """The merges of a byte-level vocabulary whose tokens at the end of a part bear a suffix."""

    def __init__(self, vocab: dict[str, int], merges: list, letters: str, suffix: str):
        self.inner = np.array([vocab[x] for x in letters], np.int64)
        self.last = np.array([vocab[x + suffix] for x in letters], np.int64)
        self.width = max(vocab.values()) + 1
        pairs = [m.split(" ") if isinstance(m, str) else m for m in merges]
        self.made = np.array([vocab[a + b] for a, b in pairs], np.int64)
        # Fixed meaning: of a pair that is listed twice the later rank holds.
        ranks = {vocab[a] * self.width + vocab[b]: i for i, (a, b) in enumerate(pairs)}
        bits = max(_SLOTS, (4 * len(ranks)).bit_length())
        self.shift, self.mask = np.uint64(64 - bits), (1 << bits) - 1
        keys, values = np.fromiter(ranks.keys(), np.int64, len(ranks)), np.fromiter(ranks.values(), np.int64, len(ranks)) << 32
        self.keys, self.values = np.full(1 << bits, -1), np.zeros(1 << bits, np.int64)
        at = self._slot(keys)
        while len(keys):
            free = self.keys[at] < 0
            self.keys[at[free]] = keys[free]
            put = self.keys[at] == keys
            self.values[at[put]] = values[put]
            keys, values, at = keys[~put], values[~put], (at[~put] + 1) & self.mask

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.view(np.uint64) * _ODD) >> self.shift).astype(np.int64)

    def _ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        keys = left * self.width + right
        at = self._slot(keys)
        met = self.keys[at]
        found = np.where(met == keys, self.values[at], _NONE)
        more = np.flatnonzero((met != keys) & (met >= 0))
        while len(more):
            at[more] = (at[more] + 1) & self.mask
            met = self.keys[at[more]]
            hit = met == keys[more]
            found[more[hit]] = self.values[at[more[hit]]]
            more = more[~hit & (met >= 0)]
        return found

    def __call__(self, parts: list[str]) -> list[bytes]:
        """The ids of parts, as little-endian 32-bit bytes; a part is not empty and holds no line feed."""
        return [ids for i in range(0, len(parts), BLOCK) for ids in self._block(parts[i : i + BLOCK])]

    def _block(self, parts: list[str]) -> list[bytes]:
        raw = np.frombuffer("\n".join(parts).encode(), np.uint8)
        gaps = np.flatnonzero(raw == 10)
        raw = np.delete(raw, gaps)
        first = np.concatenate([[0], gaps - np.arange(len(gaps))])
        n = np.diff(first, append=len(raw))
        ids = self.inner[raw]
        ids[first + n - 1] = self.last[raw[first + n - 1]]
        ranks = np.full(len(ids), _NONE)
        ranks[:-1] = self._ranks(ids[:-1], ids[1:])
        ranks[first + n - 1] = _NONE
        which, done = np.arange(len(parts)), []
        while len(which):
            best = np.minimum.reduceat(ranks + np.arange(len(ranks)), first)
            on = best < _NONE
            if not on.all():
                keep = np.repeat(on, n)
                done.append((which[~on], n[~on], ids[~keep]))
            else:
                keep = np.ones(len(ids), bool)
            best, which, n, before = best[on], which[on], n[on] - 1, first[on]
            at = best & 0xFFFFFFFF
            ids[at] = self.made[best >> 32]
            keep[at + 1] = False
            ids, ranks = ids[keep], ranks[keep]
            first = np.cumsum(n) - n
            at += first - before
            ranks[at] = _NONE
            right = at[at + 1 < first + n]
            ranks[right] = self._ranks(ids[right], ids[right + 1])
            left = at[at > first]
            ranks[left - 1] = self._ranks(ids[left - 1], ids[left])
        out: list[bytes] = [b""] * len(parts)
        for which, n, ids in done:
            flat, ends = ids.astype("<u4").tobytes(), (4 * np.cumsum(n)).tolist()
            for i, a, b in zip(which.tolist(), [0, *ends], ends):
                out[i] = flat[a:b]
        return out
