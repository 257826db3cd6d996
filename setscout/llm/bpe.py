"""Byte-pair encoding by a deterministic automaton over tokens, and decoding by its arc labels.

The automaton accepts exactly the token sequences that the merges produce. It starts as one state
with an arc back to itself for each base symbol, and each merge (u, v) -> w in turn adds a gadget:
every u-arc is led to a copy of its target that lacks the v-arc, and w-arcs are added beside the u-arcs,
ending where v-arcs end. All arcs of one label end in one state, so a token names the state it leads to, and a
state is its parent, the label taken from it and the merge that did so. Whether a state has an arc
for a token follows from these records, so the 49,000 gadgets take well under a second and no
state x token table is stored: transitions are tabulated when first met.

A pre-split word is encoded from left to right: each prefix has exactly one accepted path, whose last arc
is kept in a table; arcs that may follow are read off a trie of the vocabulary. Words repeat, so
results are kept for each piece in a bounded table.

Defined cases: null and empty texts have no tokens; strings of special tokens in a text become those tokens, as
the tokenizers library does by default; equal rows give equal rows; an empty table gives no rows; other columns are not touched.
"""

from __future__ import annotations

import functools
import hashlib
import json
import struct
import unicodedata
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from . import textblock as tb
from .session import bounded_batches

#: Fixed value: the pre-splitting pattern of the word-level vocabulary.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"

END = "</w>"
_LAST = 0x10000  # added to the last symbol of a word, which the vocabulary marks with END
PIECES = 500_000
WORDS = 350_000


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte in a byte-level vocabulary."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out, extra = [""] * 256, 256
    for b in range(256):
        out[b] = chr(b) if b in plain else chr(extra)
        extra += b not in plain
    return out


class MergeAutomaton:
    """States and arcs that the merges' gadgets leave, for tokens as numbers."""

    def __init__(self, vocab: dict[str, int], merges: list[tuple[str, str]]):
        self.left: dict[int, int] = {}
        self.right: dict[int, int] = {}
        self.born: dict[int, int] = {}  # the merge that made a token; base symbols: -1
        self.gadget: dict[tuple[int, int], int] = {}  # (u, v): the merge that took the v-arc from behind u
        self.seen: dict[tuple[int, int], bool] = {}
        made = {a + b for a, b in merges}
        self.born = {k: -1 for t, k in vocab.items() if t not in made}
        for rank, (a, b) in enumerate(merges):
            u, v, w = vocab.get(a), vocab.get(b), vocab.get(a + b)
            if u in self.born and v in self.born and w is not None and w not in self.born and self._arc(u, v):
                self.gadget[u, v] = rank
                self.left[w], self.right[w], self.born[w] = u, v, rank

    def _arc(self, u: int, t: int) -> bool:
        """Has the state that u leads to an arc t? It lacks the arc if a gadget took it, or the first
        part that t was made from at the time, from that state or from one it was copied from."""
        before_u = 1 << 60
        while True:
            x, before = t, 1 << 60
            while True:
                rank = self.gadget.get((u, x))
                if rank is not None and rank < before_u and rank <= before:
                    return False
                if x not in self.left:
                    break
                before = min(before, self.born[x])
                x = self.left[x]
            if u not in self.right:
                return True
            before_u = min(before_u, self.born[u])
            u = self.right[u]

    def arc(self, u: int, t: int) -> bool:
        known = self.seen.get((u, t))
        if known is None:
            if len(self.seen) > 4_000_000:
                self.seen.clear()
            known = self.seen[u, t] = self._arc(u, t)
        return known


class Encoder:
    """Encodes words (runs without ASCII white space) with a word-level byte vocabulary."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.path = path
        self.library = None
        self.split = regex.compile(SPLIT)
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.cut = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")") if self.special else None
        self.pieces: dict[str, tuple[int, ...]] = {}
        self._compile(spec["model"])

    def _compile(self, model: dict) -> None:
        vocab: dict[str, int] = model["vocab"]
        self.automaton = MergeAutomaton(vocab, [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]])
        self.name = {k: t for t, k in vocab.items()} | {k: t for t, k in self.special.items()}
        self.trie: dict = {}
        for t, k in vocab.items():
            if k in self.automaton.born:
                node = self.trie
                for c in self._symbols(t):
                    node = node.setdefault(c, {})
                node[None] = k
        self.symbol = byte_symbols()

    @staticmethod
    def _symbols(token: str) -> str:
        return token[: -len(END) - 1] + chr(ord(token[-len(END) - 1]) + _LAST) if token.endswith(END) and len(token) > len(END) else token

    def _piece(self, piece: str) -> tuple[int, ...]:
        """Token numbers of one pre-split piece: the one accepted path that spells it."""
        s = [self.symbol[b] for b in piece.encode()]
        s[-1] = chr(ord(s[-1]) + _LAST)
        n, arc, trie = len(s), self.automaton.arc, self.trie
        last, start = [-1] * (n + 1), [0] * (n + 1)
        for i in range(n):
            before = last[i]
            if i and before < 0:
                continue
            node = trie
            for j in range(i, n):
                node = node.get(s[j])
                if node is None:
                    break
                t = node.get(None)
                if t is not None and last[j + 1] < 0 and (i == 0 or arc(before, t)):
                    last[j + 1], start[j + 1] = t, i
        out, i = [], n
        while i:
            out.append(last[i])
            i = start[i]
        return tuple(out[::-1])

    def _library(self):
        if self.library is None:
            import os

            os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
            from tokenizers import Tokenizer

            self.library = Tokenizer.from_file(self.path)
        return self.library

    def split_word(self, word: str) -> list[str]:
        """The pieces of a word as the library normalises and pre-splits it."""
        if word.isascii():
            low = word.lower()
        elif unicodedata.is_normalized("NFC", word):
            low = "".join([c.lower() for c in word])
        else:
            low = None
        if low is None or not low.isprintable() or not word.isprintable():
            low = self._library().normalizer.normalize_str(word)
        return self.split.findall(low)

    def learn(self, words: list[str]) -> None:
        """A chance to fill the table of pieces for many words at once."""

    def word(self, word: str) -> tuple[int, ...]:
        if self.cut is not None and "<|" in word:
            out: list[int] = []
            for part in self.cut.split(word):
                if part in self.special:
                    out.append(self.special[part])
                elif part:
                    out.extend(self._plain(part))
            return tuple(out)
        return self._plain(word)

    def _plain(self, word: str) -> tuple[int, ...]:
        parts = self.split_word(word)
        if len(parts) == 1:
            return self.piece(parts[0])
        return tuple(k for p in parts for k in self.piece(p))

    def piece(self, piece: str) -> tuple[int, ...]:
        known = self.pieces.get(piece)
        if known is None:
            if len(self.pieces) >= PIECES:
                self.pieces.clear()
            known = self.pieces[piece] = self._piece(piece)
        return known

    def decode(self, ids) -> str:
        """The labels of the arcs, joined as the library joins them where no decoder is set."""
        name = self.name
        return " ".join([name[k] for k in ids])


class LibraryEncoder(Encoder):
    """The same table of pieces, filled by the tokenizers library."""

    def _compile(self, model: dict) -> None:
        """The library has the merges."""
        self.parts: dict[str, list[str]] = {}

    def _plain(self, word: str) -> tuple[int, ...]:
        parts = self.parts.get(word)
        parts = self.split_word(word) if parts is None else parts
        return self.piece(parts[0]) if len(parts) == 1 else tuple(k for p in parts for k in self.piece(p))

    def _piece(self, piece: str) -> tuple[int, ...]:
        return tuple(self._library().encode(piece, add_special_tokens=False).ids)

    def learn(self, words: list[str]) -> None:
        if len(self.pieces) >= PIECES:
            self.pieces.clear()
        self.parts = {w: self.split_word(w) for w in words if "<|" not in w}
        new = list({p for parts in self.parts.values() for p in parts} - self.pieces.keys())
        for p, e in zip(new, self._library().encode_batch_fast(new, add_special_tokens=False), strict=True):
            self.pieces[p] = tuple(e.ids)


@functools.lru_cache(maxsize=1)
def _encoder(kind: type, path: str) -> Encoder:
    return kind(path)


def vocabulary(path: str | None = None) -> str:
    if path is None:
        from setscout import _tokenizer_assets

        return _tokenizer_assets.path("word_bpe_49k.json")
    return path


class Recent:
    """What was made of each word: two generations of at most `size` words; the older is dropped as the younger fills."""

    def __init__(self, make: Callable, learn: Callable[[list[str]], None], size: int = WORDS):
        self.make, self.learn, self.size = make, learn, size
        self.young: dict[bytes, object] = {}
        self.old: dict[bytes, object] = {}

    def table(self, words: list[bytes]) -> list:
        out = list(map(self.young.get, words))
        unmet = [k for k, x in enumerate(out) if x is None]
        if unmet:
            old = self.old.get
            for k in unmet:
                out[k] = old(words[k])
            unknown = [(k, words[k].decode("utf-8", "replace")) for k in unmet if out[k] is None]
            self.learn([x for _, x in unknown])
            make = self.make
            for k, x in unknown:
                out[k] = make(x)
            if len(self.young) + len(unmet) > self.size:
                self.old, self.young = self.young, {}
            self.young.update((words[k], out[k]) for k in unmet)
        return out


def encoded(batch: pa.RecordBatch, recent: Recent) -> Iterator[tuple[int, list, np.ndarray, list[int]]]:
    """For each block of a batch: its first row, what is made of each distinct word, the number of
    each word among those, and the bounds of the documents' words."""
    data, offsets = tb.raw(batch.column("text"))
    for i, j in tb.blocks(offsets):
        block = data[offsets[i] : offsets[j]]
        w = tb.words(block, offsets[i : j + 1] - offsets[i])
        _, first, inverse = np.unique(w.hash, return_index=True, return_inverse=True)
        blob = block.tobytes()
        table = recent.table([blob[a:b] for a, b in zip(w.start[first].tolist(), w.end[first].tolist(), strict=True)])
        yield i, table, inverse, np.concatenate(([0], np.cumsum(w.n))).tolist()


def _pack(ids: tuple[int, ...]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


def encode_decode(docs: DataFrame, path: str | None = None, texts: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 for each row of docs; with texts also ids and decoded."""
    bounded_batches(docs.sparkSession)
    path = vocabulary(path)

    @tb.releasing
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = _encoder(Encoder, path)

        def make(word: str) -> tuple[bytes, bytes]:
            ids = encoder.word(word)
            return _pack(ids), encoder.decode(ids).encode()

        recent = Recent(make, encoder.learn)
        for batch in batches:
            ids = batch.column("doc_id")
            for i, table, inverse, bounds in encoded(batch, recent):
                packed, names = [x[0] for x in table], [x[1] for x in table]
                hollow = any(not x for x in packed)
                order = inverse.tolist()
                out: list[list] = [[], [], [], [], []]
                for a, b in zip(bounds, bounds[1:], strict=False):
                    own = order[a:b]
                    tokens = b"".join([packed[k] for k in own])
                    text = b" ".join([names[k] for k in own if packed[k]] if hollow else [names[k] for k in own])
                    out[0].append(len(tokens) // 4)
                    out[1].append(hashlib.sha256(tokens).hexdigest())
                    out[2].append(hashlib.sha256(text).hexdigest())
                    if texts:
                        out[3].append(np.frombuffer(tokens, "<u4").tolist())
                        out[4].append(text.decode())
                cols = [ids[i : i + len(out[0])], pa.array(out[0], pa.int64()), pa.array(out[1], pa.string()), pa.array(out[2], pa.string())]
                cols += [pa.array(out[3], pa.list_(pa.int64())), pa.array(out[4], pa.string())] if texts else []
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "ids", "decoded"][: len(cols)])

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + (", ids array<long>, decoded string" if texts else "")
    return docs.select("doc_id", "text").mapInArrow(run, schema)
