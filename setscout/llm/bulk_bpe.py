"""Token ids of all words of a block at once, equal to the tokenizers library's.

Words seen before are found by hash in sorted arrays that hold their ids. New words of printable ASCII and Latin-1 letters are
lower-cased, split and merged as matrices, one for each length: a round finds each row's merge of lowest rank and does
it. All other words (apostrophes, special tokens, further scripts, pieces above LONGEST bytes) go to the library one by one.
"""

from __future__ import annotations

import json

import numpy as np

from . import textblock as tb
from .bpe import END, LibraryEncoder, byte_symbols

LONGEST = 32
KNOWN_WORDS = 1_500_000
_NONE = np.iinfo(np.int32).max
_SLOTS = 18

_LETTER, _DIGIT, _OTHER, _SLOW = range(4)
_CLASS = np.full(256, _SLOW, np.uint8)
_CLASS[0x21:0x7F] = _OTHER
_CLASS[0x30:0x3A] = _DIGIT
_CLASS[0x41:0x5B] = _CLASS[0x61:0x7B] = _LETTER
_CLASS[[0x27, 0x3C]] = _SLOW  # apostrophes and what special tokens begin with
_CLASS[0xC3] = _LETTER  # leads U+00C0 to U+00FF


class PairTable:
    """Rank of a pair of tokens, by hash; pairs whose place is taken go to a further level."""

    def __init__(self, pairs: np.ndarray):
        self.levels = []
        rank = np.arange(len(pairs), dtype=np.int32)
        while len(rank):
            times = tb.U(int(tb.mix(np.array([len(self.levels) + 1], np.uint64))[0]) | 1)
            at = (pairs[rank] * times) >> tb.U(64 - _SLOTS)
            _, first = np.unique(at, return_index=True)
            key, value = np.full(1 << _SLOTS, np.iinfo(np.uint64).max, np.uint64), np.full(1 << _SLOTS, _NONE, np.int32)
            key[at[first]], value[at[first]] = pairs[rank[first]], rank[first]
            self.levels.append((times, key, value))
            rank = np.delete(rank, first)

    def __call__(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        pair = (a.astype(np.uint64) << tb.U(32)) | b.astype(np.uint64)
        out = np.full(pair.shape, _NONE, np.int32)
        for times, key, value in self.levels:
            at = (pair * times) >> tb.U(64 - _SLOTS)
            np.minimum(out, np.where(key[at] == pair, value[at], _NONE), out=out)
        return out


class BulkEncoder:
    def __init__(self, path: str):
        self.library = LibraryEncoder(path)
        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        vocab: dict[str, int] = model["vocab"]
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        made = [a + b for a, b in merges]
        symbols = byte_symbols()
        born = {c: -1 for s in symbols for c in (s, s + END)}
        # a merge uses what earlier ones made, and each token is made once: then a new pair never goes before the merge that made it
        self.bulk = True
        for k, (a, b) in enumerate(merges):
            self.bulk &= a in born and b in born and made[k] not in born and made[k] in vocab
            born[made[k]] = k
        self.bulk = bool(self.bulk) and all(c in vocab for s in symbols for c in (s, s + END))
        if self.bulk:
            self.rank = PairTable(np.array([vocab[a] << 32 | vocab[b] for a, b in merges], np.uint64))
            self.made = np.array([vocab[m] for m in made], np.int32)
            self.symbol = np.array([vocab[s] for s in symbols], np.int32)
            self.last = np.array([vocab[s + END] for s in symbols], np.int32)
        self._forget()

    def _forget(self) -> None:
        self.hash, self.start, self.count = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.ids = np.zeros(0, np.uint32)

    def _merge(self, t: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rows of symbols -> rows of tokens, left-aligned, and how many each has."""
        n, width = t.shape
        out, count, rows = np.zeros((n, width), np.int32), np.ones(n, np.int64), np.arange(n)
        rank = self.rank(t[:, :-1], t[:, 1:])
        while width > 1 and len(rows):
            j = rank.argmin(axis=1)
            r = rank[np.arange(len(rows)), j]
            done = r == _NONE
            if done.any():
                out[rows[done], :width], count[rows[done]] = t[done], width
                go = ~done
                t, rank, j, r, rows = t[go], rank[go], j[go], r[go], rows[go]
                if not len(rows):
                    break
            all_ = np.arange(len(rows))
            t = t[np.arange(width) != (j + 1)[:, None]].reshape(len(rows), width - 1)
            t[all_, j] = self.made[r]
            rank = rank[np.arange(width - 1) != j[:, None]].reshape(len(rows), width - 2)
            width -= 1
            k = np.flatnonzero(j > 0)
            rank[k, j[k] - 1] = self.rank(t[k, j[k] - 1], t[k, j[k]])
            k = np.flatnonzero(j < width - 1)
            rank[k, j[k]] = self.rank(t[k, j[k]], t[k, j[k] + 1])
        if len(rows):
            out[rows, 0] = t[:, 0]
        return out, count

    def _encode(self, block: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all words in order, number of ids of each)."""
        n, size = len(start), end - start
        begin = np.cumsum(size) - size
        text = tb.LOWER[block[np.repeat(start - begin, size) + np.arange(int(size.sum()))]]
        word = np.repeat(np.arange(n), size)
        kind = _CLASS[text]
        follows = np.zeros(len(text), bool)  # second bytes of Latin-1 letters
        follows[1:] = (text[:-1] == 0xC3) & (word[1:] == word[:-1])
        follows &= (text != 0x97) & (text != 0xB7)
        kind[follows] = _LETTER
        text = np.where(follows & (text < 0x9F), text + 0x20, text)
        new = kind == _DIGIT
        new[1:] |= kind[1:] != kind[:-1]
        new[begin] = True
        at = np.flatnonzero(new)
        length = np.diff(np.append(at, len(text)))
        slow = np.zeros(n, bool)
        slow[word[kind == _SLOW]] = True
        slow[word[at[length > LONGEST]]] = True
        if not self.bulk:
            slow[:] = True
        fast = ~slow[word[at]]
        at, length = at[fast], length[fast]
        owner = word[at]
        pieces, parts = np.ones(len(at), np.int64), []
        for width in np.unique(length):
            own = np.flatnonzero(length == width)
            chars = text[at[own][:, None] + np.arange(width)]
            t = self.symbol[chars]
            t[:, -1] = self.last[chars[:, -1]]
            out, pieces[own] = self._merge(t)
            parts.append((own, out))
        count = np.bincount(owner, weights=pieces, minlength=n).astype(np.int64)
        rest = {}
        if slow.any():
            blob, which = block.tobytes(), np.flatnonzero(slow)
            words = [blob[a:b].decode("utf-8", "replace") for a, b in zip(start[which].tolist(), end[which].tolist(), strict=True)]
            self.library.learn(words)
            for k, x in zip(which.tolist(), words, strict=True):
                rest[k] = self.library.word(x)
                count[k] = len(rest[k])
        ids = np.zeros(int(count.sum()), np.uint32)
        to = np.cumsum(count) - count
        within = np.cumsum(pieces) - pieces
        head = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]][: len(owner)])
        within -= np.repeat(within[head], np.diff(np.append(head, len(owner))))
        place = to[owner] + within
        for own, out in parts:
            live = np.arange(out.shape[1]) < pieces[own][:, None]
            ids[(place[own][:, None] + np.arange(out.shape[1]))[live]] = out[live]
        for k, own in rest.items():
            ids[to[k] : to[k] + len(own)] = own
        return ids, count

    def tokens(self, block: np.ndarray, w: tb.Words) -> tuple[np.ndarray, np.ndarray]:
        """(ids of the block's words in order, number of ids of each document)."""
        h, first, inverse = np.unique(w.hash, return_index=True, return_inverse=True)
        at = np.searchsorted(self.hash, h)
        unmet = np.ones(len(h), bool)
        inside = at < len(self.hash)
        unmet[inside] = self.hash[at[inside]] != h[inside]
        if unmet.any():
            f = first[unmet]
            ids, count = self._encode(block, w.start[f], w.end[f])
            self.start = np.insert(self.start, at[unmet], np.cumsum(count) - count + len(self.ids))
            self.count = np.insert(self.count, at[unmet], count)
            self.hash = np.insert(self.hash, at[unmet], h[unmet])
            self.ids = np.concatenate((self.ids, ids))
            at = np.searchsorted(self.hash, h)
        start, count = self.start[at][inverse], self.count[at][inverse]
        before = np.concatenate(([0], np.cumsum(count)))
        out = self.ids[np.repeat(start - before[:-1], count) + np.arange(before[-1])]
        if len(self.hash) > KNOWN_WORDS:
            self._forget()
        return out, np.diff(before[np.concatenate(([0], np.cumsum(w.n)))])
