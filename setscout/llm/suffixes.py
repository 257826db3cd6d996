"""Removal of byte strings that an earlier document also holds.

Every byte covered by a `length`-byte string that starts in a document with a smaller doc_id goes. Sorting all suffixes of
all texts would move each text dozens of times, so suffixes are thinned without losing a match:

1. Each `length`-byte window names the smallest hash of the GRAM-byte strings in it as its anchor. Equal windows
   have equal anchors at equal offsets, and one byte in about twenty is an anchor. The windows that name an anchor, and the
   bytes that they cover, are its context.
2. Anchors meet by hash. Where whole contexts are equal, all their windows are: the smallest doc_id keeps them and the
   others lose them. Copies, however many, end here.
3. Anchors with different contexts, of which some windows may still be equal, are decided by sorting: every chunk of documents
   sorts the suffixes that begin at these anchors and sends them front-coded; the runs are merged by a loser tree whose players
   remember the prefix they share with the last winner, so no byte known to be equal is compared again.
   The merge's common prefixes tell how far contexts agree to the right, rolling hashes how far to the left.

Texts are dealt to chunks by doc_id in one shuffle that all steps share.

Defined cases: null and empty texts have no bytes; a null doc_id counts as larger than all; rows with equal doc_id are no reason to remove
anything from each other; strings never cross rows; an empty table gives no rows; other columns are not touched.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textblock as tb
from .session import bounded_batches

LENGTH, GRAM = 50, 16
CHUNK_BYTES = 2 << 20
SHARD_BYTES = 6 << 20
U = tb.U
_MASK40 = U((1 << 40) - 1)
_LAST_ID = np.iinfo(np.int64).max
_powers: dict[str, np.ndarray] = {}


def _power_pair(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers.get("up", ())) < n:
        size = max(n, tb.BLOCK + 1024)
        for name, base in (("up", tb.BASE), ("down", U(pow(int(tb.BASE), -1, 1 << 64)))):
            p = np.full(size, base, np.uint64)
            p[0] = 1
            _powers[name] = np.cumprod(p, dtype=np.uint64)
    return _powers["up"][:n], _powers["down"][:n]


class Anchors:
    """The anchors of a chunk: where they are, which windows name them, and their contexts as distinct entries."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, ids: np.ndarray, length: int, gram: int):
        parts = [self._block(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], i, offsets[i], length, gram) for i, j in tb.blocks(offsets, tb.BLOCK // 2)]
        empty = (np.zeros(0, np.int64),) * 4 + (np.zeros(0, np.uint64),) * 2
        self.doc, self.at, self.low, self.high, anchor, context = (np.concatenate(x) for x in zip(empty, *parts, strict=True))
        order = np.lexsort((ids[self.doc], context, anchor))
        anchor, context = anchor[order], context[order]
        new = np.r_[True, (anchor[1:] != anchor[:-1]) | (context[1:] != context[:-1])][: len(order)]
        head = np.flatnonzero(new)
        self.entry = np.empty(len(order), np.int64)
        self.entry[order] = np.cumsum(new) - 1
        self.first = order[head]  # an occurrence in the entry's smallest document
        self.anchor, self.context, self.id = anchor[head], context[head], ids[self.doc[self.first]]

    @staticmethod
    def _block(block: np.ndarray, offsets: np.ndarray, doc0: int, byte0: int, length: int, gram: int) -> tuple[np.ndarray, ...]:
        n = len(block)
        if n < length:
            return (np.zeros(0, np.int64),) * 4 + (np.zeros(0, np.uint64),) * 2
        up, down = _power_pair(n)
        prefix = np.zeros(n + 1, np.uint64)
        np.cumsum(tb.BYTE_CODE[block] * up, out=prefix[1:])
        h = tb.mix((prefix[gram:] - prefix[:-gram]) * down[: n - gram + 1])
        bits = U(max(int(n).bit_length(), 1))
        place = (U(1) << bits) - U(1)
        low = (h & ~place) | np.arange(len(h), dtype=np.uint64)
        span, wide = 1, length - gram + 1
        while span * 2 <= wide:
            low = np.minimum(low[:-span], low[span:])
            span *= 2
        if wide > span:
            low = np.minimum(low[: -(wide - span)], low[wide - span :])
        p = np.arange(len(low))
        doc = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))[: len(low)]
        ok = p + length <= offsets[doc + 1]
        p, doc, at = p[ok], doc[ok], (low[ok] & place).astype(np.int64)
        if not len(p):
            return (np.zeros(0, np.int64),) * 4 + (np.zeros(0, np.uint64),) * 2
        new = np.flatnonzero(np.r_[True, (at[1:] != at[:-1]) | (doc[1:] != doc[:-1])])
        first, last, at, doc = p[new], p[np.append(new[1:] - 1, len(p) - 1)], at[new], doc[new]
        whole = (prefix[last + length] - prefix[first]) * down[first]
        whole = tb.mix(whole + tb.mix(((last - first) * 64 + (at - first)).astype(np.uint64) + U(1)))
        return doc + doc0, at + byte0, first + byte0, last + byte0, h[at] & _MASK40, whole & _MASK40


def _chunk(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, pa.Table]:
    """A chunk's bytes, offsets and ids, in an order of its own rows that every step finds again."""
    ids = np.array([_LAST_ID if x is None else x for x in table["doc_id"].to_pylist()], np.int64)
    data, offsets = tb.raw(table["text"])
    digest = np.zeros(len(ids), np.uint64)
    full = np.flatnonzero(np.diff(offsets) > 0)
    if len(full):
        digest[full] = tb.segment_hash(tb.BYTE_CODE[data], offsets[full])
    order = np.lexsort((digest, ids))
    if not (order[1:] > order[:-1]).all():
        table = table.take(pa.array(order))
        ids = ids[order]
        data, offsets = tb.raw(table["text"])
    return data, offsets, ids, table


def _bytes5(x: np.ndarray) -> bytes:
    return np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :5]).tobytes()


def _from5(b: bytes) -> np.ndarray:
    out = np.zeros((len(b) // 5, 8), np.uint8)
    out[:, :5] = np.frombuffer(b, np.uint8).reshape(-1, 5)
    return out.view("<u8").ravel()


def _small(x: np.ndarray) -> bytes:
    """Integers as differences from the least, in four bytes where they fit."""
    least = int(x.min()) if len(x) else 0
    d = x.astype(np.uint64) - np.int64(least).astype(np.uint64) if len(x) else np.zeros(0, np.uint64)
    wide = bool(len(d)) and int(d.max()) >= 1 << 32
    return np.array([least, wide], "<i8").tobytes() + d.astype("<u8" if wide else "<u4").tobytes()


def _from_small(b: bytes) -> np.ndarray:
    least, wide = np.frombuffer(b[:16], "<i8")
    return np.frombuffer(b[16:], "<u8" if wide else "<u4").astype(np.int64) + least


def _shard_runs(anchor: np.ndarray, shards: int) -> list[tuple[int, int, int]]:
    """(shard, first, last + 1) of the sorted anchors of each shard that has any: never more runs than anchors."""
    if not len(anchor):
        return []
    of = (anchor * U(shards)) >> U(40) if shards < 1 << 24 else np.array([(int(x) * shards) >> 40 for x in anchor], np.uint64)
    head = np.flatnonzero(np.r_[True, of[1:] != of[:-1]])
    return list(zip(of[head].astype(np.int64).tolist(), head.tolist(), np.append(head[1:], len(of)).tolist(), strict=True))


def front_code(strings: list[bytes]) -> tuple[bytes, bytes, bytes]:
    """Sorted strings as lengths shared with the one before, lengths of the rest, and the rest."""
    shared, rest, before = bytearray(), [], b""
    for s in strings:
        k, n = 0, min(len(s), len(before))
        while k < n and s[k] == before[k]:
            k += 1
        shared.append(k)
        rest.append(s[k:])
        before = s
    return bytes(shared), bytes(map(len, rest)), b"".join(rest)


def front_decode(shared: bytes, sizes: bytes, rest: bytes) -> list[bytes]:
    out, at, before = [], 0, b""
    for k, n in zip(shared, sizes, strict=True):
        before = before[:k] + rest[at : at + n]
        at += n
        out.append(before)
    return out


def loser_tree_merge(runs: list[tuple[list[bytes], bytes]]) -> tuple[list[tuple[int, int]], list[int]]:
    """Merge sorted runs (strings, length shared with the string before): ((run, index) in order, length shared with the one before).

    Each player knows how much it shares with the last winner. Of two players the one that shares more is smaller; only
    if they share as much are bytes compared, from there on, and the loser then knows what it shares with the winner."""
    runs = [r for r in runs]
    width = 1
    while width < max(len(runs), 1):
        width *= 2
    text: list[bytes | None] = [r[0][0] if r[0] else None for r in runs] + [None] * (width - len(runs))
    known = [0] * width
    at = [0] * width
    loser = [0] * width

    def play(a: int, b: int) -> tuple[int, int]:
        x, y = text[a], text[b]
        if y is None:
            return a, b
        if x is None:
            return b, a
        h = known[a]
        if h != known[b]:
            return (a, b) if h > known[b] else (b, a)
        n = min(len(x), len(y))
        while h < n and x[h] == y[h]:
            h += 1
        if h == len(x) or (h < len(y) and x[h] < y[h]):
            known[b] = h
            return a, b
        known[a] = h
        return b, a

    up = list(range(width))
    node = width
    while len(up) > 1:
        node //= 2
        nxt = []
        for k in range(0, len(up), 2):
            win, lose = play(up[k], up[k + 1])
            loser[node + k // 2] = lose
            nxt.append(win)
        up = nxt
    best = up[0]
    order: list[tuple[int, int]] = []
    common: list[int] = []
    while text[best] is not None:
        k = at[best]
        order.append((best, k))
        common.append(known[best])
        strings, shared = runs[best]
        k += 1
        at[best] = k
        if k < len(strings):
            text[best], known[best] = strings[k], shared[k]
        else:
            text[best] = None
        spot = (best + width) // 2
        while spot:
            best, loser[spot] = play(best, loser[spot])
            spot //= 2
    return order, common


def partial_matches(common: np.ndarray, left: np.ndarray, near: np.ndarray, far: np.ndarray, ids: np.ndarray, length: int) -> np.ndarray:
    """For contexts in suffix order: a bit for each distance from window start to anchor whose window an earlier document has.

    common: bytes of the suffix shared with the one before. left: the bytes before the anchor, nearest first. near, far: least and
    greatest distance of each context's windows."""
    mask = np.zeros(len(ids), np.uint64)
    rolled = np.zeros(len(ids), np.uint64)
    for d in range(left.shape[1] + 1):
        if d:
            rolled = rolled * tb.BASE + tb.BYTE_CODE[left[:, d - 1]]
        own = np.flatnonzero((near <= d) & (d <= far))
        if not len(own):
            continue
        run = np.cumsum(common < length - d).astype(np.uint64)
        key = tb.mix(tb.mix(rolled[own] + U(7)) + run[own])
        _, inverse = np.unique(key, return_inverse=True)
        least = np.full(len(own), _LAST_ID, np.int64)
        np.minimum.at(least, inverse, ids[own])
        hit = own[ids[own] > least[inverse]]
        mask[hit] |= U(1) << U(d)
    return mask


_NOTE = "chunk int, shard int, kind string, blob binary"


def _rows(chunk: int, shards: list[int], kind: str, blobs: list[bytes]) -> pa.Table:
    n = len(shards)
    return pa.table({"chunk": pa.array([chunk] * n, pa.int32()), "shard": pa.array(shards, pa.int32()), "kind": pa.array([kind] * n, pa.string()), "blob": pa.array(blobs, pa.binary())})


def _join(parts: list[bytes]) -> bytes:
    return np.array([len(parts), *map(len, parts)], "<i8").tobytes() + b"".join(parts)


def _split(b: bytes) -> list[bytes]:
    n = int(np.frombuffer(b[:8], "<i8")[0])
    sizes = np.frombuffer(b[8 : 8 * (n + 1)], "<i8")
    at = np.concatenate(([0], np.cumsum(sizes))) + 8 * (n + 1)
    return [b[x:y] for x, y in zip(at[:-1], at[1:], strict=True)]


def covered(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, chunk_bytes: int = CHUNK_BYTES, shard_bytes: int = SHARD_BYTES, least_chunks: int = 1, finish=None, schema="", rest=()) -> DataFrame:
    """finish(table, ids, data, offsets, removed mask) of each chunk of documents as rows of `schema`; the table also has the columns `rest`."""
    bounded_batches(docs.sparkSession)
    total = docs.agg(F.sum(F.octet_length("text"))).head()[0] or 0
    chunks, shards = max(least_chunks, -(-total // chunk_bytes)), max(least_chunks, -(-total // shard_bytes))
    dealt = docs.select("doc_id", "text", *rest, F.pmod(F.xxhash64("doc_id"), F.lit(chunks)).cast("int").alias("chunk"))

    @tb.releasing
    def send(key: tuple, table: pa.Table) -> pa.Table:
        data, offsets, ids, _ = _chunk(table)
        a = Anchors(data, offsets, ids, length, gram)
        out = [(s, _join([_bytes5(a.anchor[x:y]), _bytes5(a.context[x:y]), _small(a.id[x:y])])) for s, x, y in _shard_runs(a.anchor, shards)]
        return _rows(key[0].as_py(), [s for s, _ in out], "entries", [b for _, b in out])

    @tb.releasing
    def meet(key: tuple, table: pa.Table) -> pa.Table:
        parts = [_split(b) for b in table["blob"].to_pylist()]
        chunk = table["chunk"].to_pylist()
        anchor, context = (np.concatenate([_from5(p[k]) for p in parts]) for k in (0, 1))
        ids = np.concatenate([_from_small(p[2]) for p in parts])
        order = np.lexsort((ids, context, anchor))
        x, y = anchor[order], context[order]
        new_anchor = np.r_[True, x[1:] != x[:-1]]
        new = new_anchor | np.r_[True, y[1:] != y[:-1]]
        entry = np.cumsum(new) - 1
        later = np.empty(len(order), bool)
        later[order] = ids[order] > ids[order][np.flatnonzero(new)][entry]
        group = np.cumsum(new_anchor) - 1
        several = np.empty(len(order), bool)
        several[order] = (np.bincount(group, weights=new) > 1)[group]
        cut_ = np.cumsum([len(p[0]) // 5 for p in parts])[:-1]
        blobs = [_join([np.packbits(m).tobytes(), np.packbits(v).tobytes()]) for m, v in zip(np.split(later, cut_), np.split(several, cut_), strict=True)]
        shard = key[0].as_py()
        return pa.table({"chunk": pa.array(chunk, pa.int32()), "shard": pa.array([shard] * len(chunk), pa.int32()), "kind": pa.array(["flags"] * len(chunk)), "blob": pa.array(blobs, pa.binary())})

    def flags(a: Anchors, table: pa.Table) -> tuple[np.ndarray, np.ndarray]:
        later, several = np.zeros(len(a.anchor), bool), np.zeros(len(a.anchor), bool)
        place = {s: (x, y) for s, x, y in _shard_runs(a.anchor, shards)}
        for s, kind, blob in zip(table["shard"].to_pylist(), table["kind"].to_pylist(), table["blob"].to_pylist(), strict=True):
            if kind == "flags":
                x, y = place[s]
                for mask, b in zip((later, several), _split(blob), strict=True):
                    mask[x:y] = np.unpackbits(np.frombuffer(b, np.uint8), count=y - x).astype(bool)
        return later, several

    @tb.releasing
    def runs(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        data, offsets, ids, _ = _chunk(left)
        a = Anchors(data, offsets, ids, length, gram)
        later, several = flags(a, right)
        mine = np.flatnonzero(several & ~later)
        blob, out = data.tobytes(), []
        for s, x, y in _shard_runs(a.anchor[mine], shards):
            own = mine[x:y]
            f = a.first[own]
            begin, at, end = a.low[f].tolist(), a.at[f].tolist(), (a.high[f] + length).tolist()
            suffix = [blob[p:q] for p, q in zip(at, end, strict=True)]
            order = sorted(range(len(own)), key=suffix.__getitem__)
            before = b"".join(blob[begin[k] : at[k]][::-1].ljust(length - gram, b"\0") for k in order)
            o = np.array(order)
            out.append((s, _join([*front_code([suffix[k] for k in order]), before, (a.at[f] - a.high[f])[o].astype(np.uint8).tobytes(), (a.at[f] - a.low[f])[o].astype(np.uint8).tobytes(), a.id[own][o].astype("<i8").tobytes(), own[o].astype("<i4").tobytes()])))
        return _rows(key[0].as_py(), [s for s, _ in out], "run", [b for _, b in out])

    @tb.releasing
    def merge(key: tuple, table: pa.Table) -> pa.Table:
        parts = [_split(b) for b in table["blob"].to_pylist()]
        chunk = table["chunk"].to_pylist()
        order, common = loser_tree_merge([(front_decode(*p[:3]), p[0]) for p in parts])
        begin = np.concatenate(([0], np.cumsum([len(p[0]) for p in parts])))
        run, index = (np.array(x, np.int64) for x in zip(*order, strict=True))
        flat = begin[run] + index
        get = lambda k, kind: np.frombuffer(b"".join(p[k] for p in parts), kind)
        left = get(3, np.uint8).reshape(-1, length - gram)[flat]
        mask = partial_matches(np.array(common, np.int64), left, get(4, np.uint8)[flat].astype(np.int64), get(5, np.uint8)[flat].astype(np.int64), get(6, "<i8")[flat], length)
        entry = get(7, "<i4")[flat]
        out = []
        for k in range(len(parts)):
            hit = (run == k) & (mask > 0)
            if hit.any():
                out.append((chunk[k], _join([entry[hit].astype("<i4").tobytes(), mask[hit].astype("<u8").tobytes()])))
        n, shard = len(out), key[0].as_py()
        return pa.table({"chunk": pa.array([c for c, _ in out], pa.int32()), "shard": pa.array([shard] * n, pa.int32()), "kind": pa.array(["mask"] * n, pa.string()), "blob": pa.array([b for _, b in out], pa.binary())})

    @tb.releasing
    def remove(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        data, offsets, ids, left = _chunk(left)
        a = Anchors(data, offsets, ids, length, gram)
        later, _ = flags(a, right)
        whole = later[a.entry] | (ids[a.doc] > a.id[a.entry])
        step = np.zeros(len(data) + 1, np.int64)
        np.add.at(step, a.low[whole], 1)
        np.add.at(step, a.high[whole] + length, -1)
        mask = np.zeros(len(a.anchor), np.uint64)
        for kind, blob in zip(right["kind"].to_pylist(), right["blob"].to_pylist(), strict=True):
            if kind == "mask":
                entry, bits = _split(blob)
                mask[np.frombuffer(entry, "<i4")] = np.frombuffer(bits, "<u8")
        part = np.flatnonzero((mask[a.entry] > 0) & ~whole)
        for d in range(length - gram + 1):
            p = a.at[part[(mask[a.entry[part]] >> U(d)) & U(1) > 0]] - d
            np.add.at(step, p, 1)
            np.add.at(step, p + length, -1)
        return finish(left, ids, data, offsets, np.cumsum(step)[:-1] > 0)

    grouped = dealt.groupBy("chunk")
    entries = grouped.applyInArrow(send, _NOTE)
    marks = entries.groupBy("shard").applyInArrow(meet, _NOTE)
    sent = grouped.cogroup(marks.groupBy("chunk")).applyInArrow(runs, _NOTE)
    masks = sent.groupBy("shard").applyInArrow(merge, _NOTE)
    return grouped.cogroup(marks.unionByName(masks).groupBy("chunk")).applyInArrow(remove, schema)


def _kept(ids: np.ndarray, data: np.ndarray, offsets: np.ndarray, gone: np.ndarray):
    for k in range(len(ids)):
        own, cut_ = data[offsets[k] : offsets[k + 1]], gone[offsets[k] : offsets[k + 1]]
        yield (own[~cut_] if cut_.any() else own), cut_


def dedup(docs: DataFrame, **options) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, one row for each row of docs."""

    def finish(table: pa.Table, ids: np.ndarray, data: np.ndarray, offsets: np.ndarray, gone: np.ndarray) -> pa.Table:
        out: list[list] = [[], [], []]
        for kept, mask in _kept(ids, data, offsets, gone):
            out[0].append(int(mask.sum()))
            out[1].append(int((mask[1:] & ~mask[:-1]).sum() + (mask[:1]).sum()))
            out[2].append(hashlib.sha256(kept.tobytes()).hexdigest())
        own = pa.array(ids, mask=ids == _LAST_ID)
        return pa.table({"doc_id": own, "n_bytes": np.diff(offsets), "n_removed": pa.array(out[0], pa.int64()), "n_spans": pa.array(out[1], pa.int64()), "kept_sha256": pa.array(out[2], pa.string())})

    return covered(docs, finish=finish, schema="doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string", **options)


def whole_characters(own: np.ndarray, gone: np.ndarray) -> np.ndarray:
    """The removal mask shrunk so that no character loses only some of its bytes."""
    lead = (own & 0xC0) != 0x80
    char = np.cumsum(lead)
    lost = np.bincount(char, weights=gone, minlength=int(char[-1]) + 1 if len(char) else 1)
    size = np.bincount(char, minlength=len(lost))
    return (lost == size)[char]


def texts(docs: DataFrame, rest=(), types: str = "", **options) -> DataFrame:
    """doc_id, text and the columns `rest` (DDL: `types`): each row's text without what goes; a character of which only a part would go stays."""

    def finish(table: pa.Table, ids: np.ndarray, data: np.ndarray, offsets: np.ndarray, gone: np.ndarray) -> pa.Table:
        out = []
        for k in range(len(ids)):
            own, cut_ = data[offsets[k] : offsets[k + 1]], gone[offsets[k] : offsets[k + 1]]
            out.append(own[~whole_characters(own, cut_)].tobytes().decode("utf-8", "replace") if cut_.any() else own.tobytes().decode("utf-8", "replace"))
        return pa.table({"doc_id": pa.array(ids, mask=ids == _LAST_ID), "text": pa.array(out, pa.string())} | {c: table[c] for c in table.column_names if c not in ("doc_id", "text", "chunk")})

    return covered(docs, finish=finish, schema="doc_id long, text string" + types, rest=rest, **options)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: all rows, their texts without what an earlier document holds; n_chars follows the text, other columns stay."""
    others = [f for f in docs.schema if f.name not in ("doc_id", "text", "n_chars")]
    carried = [docs[f"`{f.name}`"].alias(f"_rest{k}") for k, f in enumerate(others)]
    types = "".join(f", _rest{k} {f.dataType.simpleString()}" for k, f in enumerate(others))
    own = {f.name: F.col(f"_rest{k}") for k, f in enumerate(others)} | {"doc_id": F.col("doc_id"), "text": F.col("text"), "n_chars": F.length("text").cast("long")}
    return texts(docs, carried, types).select(*(own[c].alias(c) for c in docs.columns))
