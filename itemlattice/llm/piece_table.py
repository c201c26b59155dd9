"""Table of text pieces and their token ids, filled and looked up for whole arrays at once, exact for every piece.

A piece of up to ``LONG`` bytes is taken as 64-bit words of its bytes.  A hash of the words finds a place in the table,
and the words and the length that stand there are compared with the piece's own: pieces that share a hash are different
entries.  Longer pieces are keys of a dictionary.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

#: Bytes of the longest piece that is kept as words, and of all longer ones that are kept at once.
LONG, LONG_BYTES = 64, 32 << 20
_MASKS = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
_MIX = np.uint64(0x9E3779B97F4A7C15)


class Pieces:
    """The parts raw[start:stop] of an array of bytes, none longer than ``LONG``, as words and hashes."""

    def __init__(self, raw: np.ndarray, start: np.ndarray, stop: np.ndarray):
        self.length = stop - start
        self.count = (self.length + 7) >> 3
        self.first = np.cumsum(self.count) - self.count
        total = int(self.count.sum())
        place = np.arange(total) - np.repeat(self.first, self.count)
        padded = np.zeros(len(raw) + 8, np.uint8)
        padded[: len(raw)] = raw
        words = np.ndarray((len(raw) + 1,), "<u8", padded, strides=(1,))  # the eight bytes from each place on
        left = np.repeat(self.length, self.count) - 8 * place
        self.words = words[np.repeat(start, self.count) + 8 * place] & _MASKS[np.minimum(left, 8)]
        h = self.length.astype(np.uint64) * _MIX
        for k in range(int(self.count.max(initial=0))):
            some = np.flatnonzero(self.count > k)
            x = (h[some] ^ self.words[self.first[some] + k]) * _MIX
            h[some] = x ^ x >> np.uint64(29)
        h *= _MIX
        self.hashes = np.maximum(h ^ h >> np.uint64(32), np.uint64(1))


class IdTable:
    """Pieces and the ids of each; open addressing by the hashes of the pieces."""

    def __init__(self, bits: int = 16):
        self.keys, self.at = np.zeros(1 << bits, np.uint64), np.full(1 << bits, -1, np.int32)
        self.start, self.flat = np.zeros(1, np.int64), np.zeros(0, np.uint32)
        self.hashes, self.length, self.first, self.words = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64)
        self.long: dict[bytes, int] = {}
        self.long_bytes = 0

    def __len__(self) -> int:
        return len(self.start) - 1

    def _same(self, entries: np.ndarray, pieces: Pieces, at: np.ndarray) -> np.ndarray:
        """Whether each entry is the piece beside it, by length and all words."""
        same = self.length[entries] == pieces.length[at]
        open_ = np.flatnonzero(same)
        for k in range(LONG // 8):
            open_ = open_[pieces.count[at[open_]] > k]
            if not len(open_):
                break
            same[open_] = self.words[self.first[entries[open_]] + k] == pieces.words[pieces.first[at[open_]] + k]
            open_ = open_[same[open_]]
        return same

    def find(self, pieces: Pieces) -> np.ndarray:
        """Entry of each piece, -1 for unknown ones."""
        mask = len(self.keys) - 1
        slot, out = (pieces.hashes & np.uint64(mask)).astype(np.int64), np.full(len(pieces.hashes), -1, np.int64)
        open_ = np.arange(len(out))
        while len(open_):
            key = self.keys[slot[open_]]
            likely = open_[key == pieces.hashes[open_]]
            entries = self.at[slot[likely]]
            hit = self._same(entries, pieces, likely)
            out[likely[hit]] = entries[hit]
            open_ = open_[(key != 0) & (out[open_] < 0)]
            slot[open_] = (slot[open_] + 1) & mask
        return out

    def add(self, pieces: Pieces, at: np.ndarray, ids: list[list[int]]) -> None:
        """New pieces that aren't in the table, with distinct hashes."""
        n = len(self)
        self._ids(ids)
        count = pieces.count[at]
        self.hashes = np.concatenate([self.hashes, pieces.hashes[at]])
        self.length = np.concatenate([self.length, pieces.length[at]])
        self.first = np.concatenate([self.first, len(self.words) + np.cumsum(count) - count])
        place = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count)
        self.words = np.concatenate([self.words, pieces.words[np.repeat(pieces.first[at], count) + place]])
        if len(self) * 3 > len(self.keys):
            size = 1 << int(len(self) * 4).bit_length()
            self.keys, self.at = np.zeros(size, np.uint64), np.full(size, -1, np.int32)
            self._put(np.flatnonzero(self.length <= LONG))
        else:
            self._put(np.arange(n, len(self)))

    def _ids(self, ids: list[list[int]]) -> None:
        each = np.fromiter(map(len, ids), np.int64, len(ids))
        self.start = np.concatenate([self.start, self.start[-1] + np.cumsum(each)])
        self.flat = np.concatenate([self.flat, np.fromiter((i for x in ids for i in x), np.uint32, int(each.sum()))])

    def _put(self, entries: np.ndarray) -> None:
        """Gives each entry the first free place from its hash on; entries of one hash get several."""
        mask = len(self.keys) - 1
        slot = (self.hashes[entries] & np.uint64(mask)).astype(np.int64)
        while len(entries):
            free = self.at[slot] < 0
            self.at[slot[free]] = entries[free]
            won = self.at[slot] == entries
            self.keys[slot[won]] = self.hashes[entries[won]]
            entries, slot = entries[~won], (slot[~won] + 1) & mask

    def _long(self, piece: bytes, encode: Callable[[list[bytes]], list[list[int]]]) -> int:
        """Entry of a piece that is longer than ``LONG``; it has no words and no place."""
        if (entry := self.long.get(piece)) is None:
            entry = self.long[piece] = len(self)
            self.long_bytes += len(piece)
            self._ids(encode([piece]))
            self.hashes, self.length = np.append(self.hashes, np.uint64(0)), np.append(self.length, len(piece))
            self.first = np.append(self.first, len(self.words))
        return entry

    def full(self, limit: int) -> bool:
        return len(self) > limit or self.long_bytes > LONG_BYTES

    def ids_of(self, raw: np.ndarray, start: np.ndarray, stop: np.ndarray, encode: Callable[[list[bytes]], list[list[int]]]) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the parts raw[start:stop] in a row, and how many each has; ``encode`` is asked for the pieces not met before."""
        entry = np.full(len(start), -1, np.int64)
        short = np.flatnonzero(stop - start <= LONG)
        pieces = Pieces(raw, start[short], stop[short])
        found = self.find(pieces)
        while len(missing := np.flatnonzero(found < 0)):
            # pieces of one hash come one by one
            fresh = missing[np.unique(pieces.hashes[missing], return_index=True)[1]]
            body, at = raw.tobytes(), short[fresh]
            self.add(pieces, fresh, encode([body[i:j] for i, j in zip(start[at].tolist(), stop[at].tolist(), strict=True)]))
            again = Pieces(raw, start[short[missing]], stop[short[missing]])
            found[missing] = self.find(again)
        entry[short] = found
        for k in np.flatnonzero(stop - start > LONG).tolist():
            entry[k] = self._long(raw[start[k] : stop[k]].tobytes(), encode)
        first, each = self.start[entry], self.start[entry + 1] - self.start[entry]
        return self.flat[np.repeat(first - (np.cumsum(each) - each), each) + np.arange(int(each.sum()))], each
