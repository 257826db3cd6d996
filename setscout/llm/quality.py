"""Quality rules by n-gram perplexity.

The language model is an interpolated modified Kneser-Ney model over the bytes of texts, one model
for each language. A text is read as its words with one space after each, so n-grams cross word
bounds, the order of the words counts, and every text, in any script, is covered without an
unknown symbol. Spark counts the n-grams of all documents, each distinct text of a language once
however often it was copied, derives the continuation counts of the shorter orders by grouping,
and makes one entry for each highest-order n-gram: its count, its context's total and freed mass,
and the next lower order's probability. The entries are range-partitioned into shards of about `shard_entries`, each a
sorted array of packed n-grams that keeps a context's entries together. A task looks its documents' n-grams up
shard after shard and holds one shard at a time, so neither texts nor n-grams of documents are shuffled or joined, whatever
the model's size; a small model is one shard.

A document is scored without its own counts: they are taken from the n-gram's count, from its
context's total and from the freed mass, so what only this text has falls to the lower orders.
The lower orders themselves are those of all documents.

Each language gets a band of log perplexity a word: `below` robust deviations under the median to
`above` over it; what lies outside is rejected. It is taken a word and not a byte, because symbols glued to words are cheap bytes and lists of
keywords dear words. The reported perplexity is exp(-mean log probability) over the bytes of the words and one end symbol a word.

Defined cases: null and empty texts have no words and fail the base rules; a null language is a
language of its own (""); documents that fail the base rules still count for the model, but not
for the bands; a repeated row is judged like its twin; an empty table gives no rows; other
columns of the input are not touched.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import textblock as tb
from .session import bounded_batches, cut

#: The characters that count as symbols.
SYMBOLS = "#*$%&|<>"

ORDER = 5
RANGE = tb.U(8 * (ORDER - 2))  # shards part n-grams by their first two bytes
PAD = 0x20
SLICE = 200_000  # entries of the model that go to the driver at once
BROADCAST_KEYS = 2_000_000  # keys of repeated texts that are sent to the executors; more are joined by a shuffle
_SYMBOL = np.zeros(256, dtype=bool)
_SYMBOL[[ord(c) for c in SYMBOLS]] = True


@dataclass(frozen=True)
class QualityRules:
    """min_words: fewer fail. repeat_percent: more words than this in repeated three-word windows fail.
    below, above: robust standard deviations of log perplexity a word kept under and over the median.
    min_spread: the least robust deviation, so that a very even language isn't cut to nothing.
    shard_entries: entries of the model that a task holds at once, about (up to 40 bytes an entry)."""

    min_words: int = 50
    repeat_percent: int = 50
    below: float = 2.5
    above: float = 3.0
    min_spread: float = 0.02
    shard_entries: int = 4_000_000


def _text_grams(data: np.ndarray, w: tb.Words) -> tuple[np.ndarray, np.ndarray]:
    """Packed byte n-grams (oldest byte highest) of each text, its words with a space after each, and the document of each."""
    size = w.end - w.start
    if not len(size):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    lead = np.where(np.r_[True, w.doc[1:] != w.doc[:-1]], ORDER - 1, 0)  # spaces before a text
    at = np.cumsum(lead + size + 1) - size - 1  # a word's first byte
    padded = np.full(int(at[-1] + size[-1] + 1), PAD, dtype=np.uint64)
    inside, before = np.arange(int(size.sum())), np.cumsum(size) - size
    padded[np.repeat(at - before, size) + inside] = data[np.repeat(w.start - before, size) + inside]
    n = len(padded) - ORDER + 1
    gram = np.zeros(n, np.uint64)
    for k in range(ORDER):
        gram = (gram << tb.U(8)) | padded[k : k + n]
    begin = np.cumsum(size + 1) - size - 1
    pick = np.repeat(at - (ORDER - 1) - begin, size + 1) + np.arange(int((size + 1).sum()))
    return gram[pick].astype(np.int64), np.repeat(w.doc, size + 1)


def _doc_grams(data: np.ndarray, w: tb.Words) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, n-gram, count) of a block, ordered by document and n-gram."""
    gram, doc = _text_grams(data, w)
    packed = np.sort((doc.astype(np.uint64) << tb.U(8 * ORDER)) | gram.astype(np.uint64))
    head = np.flatnonzero(np.r_[True, packed[1:] != packed[:-1]]) if len(packed) else np.zeros(0, np.int64)
    n = np.diff(np.append(head, len(packed)))
    packed = packed[head]
    return (packed >> tb.U(8 * ORDER)).astype(np.int64), (packed & tb.U((1 << (8 * ORDER)) - 1)).astype(np.int64), n


def _each_block(batch: pa.RecordBatch) -> Iterator[tuple]:
    data, offsets = tb.raw(batch.column("text"))
    names = batch.column("lang").to_pylist()
    known = {x: k for k, x in enumerate(dict.fromkeys(x or "" for x in names))}
    lang = np.array([known[x or ""] for x in names], dtype=np.int64)
    for first, last in tb.blocks(offsets):
        for i in range(first, last, 1 << 16):  # a document's number has 16 bits beside its n-grams
            j = min(last, i + (1 << 16))
            yield i, j, data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], lang[i:j], list(known)


@tb.releasing
def _count_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: dict[str, list] = {}
    size = 0

    def merged(parts: list) -> tuple[np.ndarray, np.ndarray]:
        gram, n = (np.concatenate(x) for x in zip(*parts, strict=True))
        order = np.argsort(gram, kind="stable")
        gram, n = gram[order], n[order]
        head = np.flatnonzero(np.r_[True, gram[1:] != gram[:-1]]) if len(gram) else np.zeros(0, np.int64)
        return gram[head], np.add.reduceat(n, head) if len(head) else n

    def out() -> Iterator[pa.RecordBatch]:
        for name, parts in held.items():
            gram, n = merged(parts)
            for k in range(0, len(gram), 1 << 18):
                g = gram[k : k + (1 << 18)]
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(g)), pa.array(g), pa.array(n[k : k + (1 << 18)])], names=["lang", "gram", "n"])
        held.clear()

    for batch in batches:
        copies = batch.column("copies").to_numpy()
        for i, j, block, offsets, lang, names in _each_block(batch):
            w = tb.words(block, offsets)
            if not len(w.hash):
                continue
            gram, doc = _text_grams(block, w)
            times = copies[i:j]
            which = lang * (int(times.max()) + 1) + times
            for x in np.unique(which[w.doc]):
                k, often = divmod(int(x), int(times.max()) + 1)
                g, n = np.unique(gram[which[doc] == x], return_counts=True)
                held.setdefault(names[k], []).append((g, n / often))
                size += len(g)
            if size > 1_000_000:
                for name in held:
                    held[name] = [merged(held[name])]
                size = sum(len(x[0][0]) for x in held.values())
                if size > 700_000:
                    yield from out()
                    size = 0
    yield from out()


def count_ngrams(docs: DataFrame) -> DataFrame:
    """(lang, gram, n): counts of all highest-order byte n-grams of all distinct texts of each language."""
    text, lang = F.coalesce("text", F.lit("")), F.coalesce("lang", F.lit(""))
    keyed = docs.select(text.alias("text"), lang.alias("lang"), F.xxhash64(text, lang).alias("k1"), F.xxhash64(lang, F.lit(1), text).alias("k2"))
    copied = cut(keyed.groupBy("k1", "k2").agg(F.count("*").alias("copies")).where("copies > 1"))
    if copied.count() <= BROADCAST_KEYS:
        copied = F.broadcast(copied)
    part = keyed.join(copied, ["k1", "k2"], "left").select("text", "lang", F.coalesce("copies", F.lit(1)).alias("copies")).mapInArrow(_count_batches, "lang string, gram long, n double")
    # c copies bring 1/c of a text's counts each, so the sums are whole but for rounding
    return part.groupBy("lang", "gram").agg(F.round(F.sum("n")).cast("long").alias("n"))


def kneser_ney(counts: DataFrame, order: int = ORDER) -> DataFrame:
    """(lang, gram, n, total, free, low, d1, d2, d3) for every counted n-gram, by interpolated modified Kneser-Ney smoothing.

    The shorter orders use numbers of distinct left extensions. Each order's three discounts
    come from its own counts of counts; where those are too few, 1/2, 1 and 3/2 stand in."""
    orders = {order: counts.withColumnRenamed("n", "a")}
    for k in range(order - 1, 0, -1):
        orders[k] = cut(orders[k + 1].groupBy("lang", F.col("gram").bitwiseAND((1 << (8 * k)) - 1).alias("gram")).agg(F.count("*").alias("a")))
    below = None
    for k in range(1, order + 1):
        t = orders[k]
        seen = t.groupBy("lang").agg(*(F.count(F.when(F.col("a") == i, 1)).alias(f"t{i}") for i in (1, 2, 3, 4)))
        ratio = F.col("t1") / (F.col("t1") + 2 * F.col("t2"))
        sound = F.least("t1", "t2", "t3", "t4") > 0
        d = [F.when(sound, i - (i + 1) * ratio * F.col(f"t{i + 1}") / F.col(f"t{i}")).otherwise(i / 2) for i in (1, 2, 3)]
        d = [F.least(F.greatest(x, F.lit(0.05)), F.lit(float(i))).alias(f"d{i}") for i, x in enumerate(d, 1)]
        context = Window.partitionBy("lang", "context")
        rows = (
            t.join(F.broadcast(seen.select("lang", *d)), "lang")  # one row a language
            .withColumn("context", F.shiftright("gram", 8))
            .withColumn("total", F.sum("a").over(context))
            .withColumn("free", sum(F.col(f"d{i}") * F.count(F.when(F.col("a") == i if i < 3 else F.col("a") >= 3, 1)).over(context) for i in (1, 2, 3)))
            .withColumn("own", (F.col("a") - F.when(F.col("a") == 1, F.col("d1")).when(F.col("a") == 2, F.col("d2")).otherwise(F.col("d3"))) / F.col("total"))
            .withColumn("suffix", F.col("gram").bitwiseAND((1 << (8 * (k - 1))) - 1))
        )
        if below is None:
            rows = rows.withColumn("low", F.lit(1 / 256))
        else:
            rows = rows.join(below.select("lang", F.col("gram").alias("suffix"), F.col("p").alias("low")), ["lang", "suffix"])
        below = rows.select("lang", "gram", (F.col("own") + F.col("free") / F.col("total") * F.col("low")).alias("p"))
    return rows.select("lang", "gram", F.col("a").alias("n"), "total", "free", "low", "d1", "d2", "d3")


def code_of(lang: np.ndarray, gram: np.ndarray, order: int) -> np.ndarray:
    """One number for a language's n-gram, ordered by language and n-gram."""
    return (lang.astype(np.uint64) << np.uint64(8 * order)) | gram.astype(np.uint64)


class SortedShard:
    """A range of the model as a sorted array of languages' n-grams, with the columns of kneser_ney() for n-grams, contexts and languages."""

    def __init__(self, pieces: list[dict[str, np.ndarray]], discounts: pa.Table):
        """pieces: columns lang (places in the discounts' order), gram, n, low, total, free of the shard's entries, in any order; no other
        shard has n-grams of the same contexts. discounts: d1, d2, d3 of each language."""
        names = discounts["lang"].to_pylist()
        order = sorted(range(len(names)), key=lambda k: names[k].encode())
        self.number = {names[k]: i for i, k in enumerate(order)}
        by = np.array([discounts[f"d{i}"].to_numpy() for i in (1, 2, 3)])[:, order]
        self.discounts = np.vstack([np.zeros(len(names)), by])
        rank = np.argsort(order) if names else np.zeros(0, np.int64)
        get = lambda c: np.concatenate([p.pop(c) for p in pieces]) if pieces else np.zeros(0, np.int64)
        self.keys = code_of(rank[get("lang")], get("gram"), ORDER)
        sort = np.argsort(self.keys)
        self.keys = self.keys[sort]
        n = get("n")[sort]
        self.n = n.astype(np.uint32) if n.max(initial=0) < 1 << 32 else n
        self.low = get("low")[sort]
        head = np.r_[True, self.keys[1:] >> 8 != self.keys[:-1] >> 8][: len(self.keys)]
        self.context = (np.cumsum(head) - 1).astype(np.int32)
        self.total, self.free = get("total")[sort[head]], get("free")[sort[head]]

    def score(self, names: list[str], lang: np.ndarray, doc: np.ndarray, gram: np.ndarray, own: np.ndarray, docs: int) -> np.ndarray:
        """Each document's log probability of the n-grams of this shard, without its own counts. Its n-grams come in order; all were counted."""
        number = np.array([self.number.get(x, -1) for x in names], dtype=np.int64)
        of = number[lang[doc]]
        key = code_of(np.maximum(of, 0), gram, ORDER)
        mine = (of >= 0) & (key >> RANGE >= self.keys[0] >> RANGE) & (key >> RANGE <= self.keys[-1] >> RANGE) if len(self.keys) else np.zeros(len(doc), bool)
        if not mine.all():
            key, of, doc, gram, own = key[mine], of[mine], doc[mine], gram[mine], own[mine]
        if not len(doc):
            return np.zeros(docs)
        at = np.searchsorted(self.keys, key)
        n, low, place = self.n[at].astype(np.int64), self.low[at], self.context[at]
        context = np.cumsum(np.r_[True, (doc[1:] != doc[:-1]) | (gram[1:] >> 8 != gram[:-1] >> 8)]) - 1
        rest = n - own
        kept = self.discounts[np.minimum(rest, 3), of]
        total = self.total[place] - np.bincount(context, weights=own)[context]
        free = self.free[place] + np.bincount(context, weights=kept - self.discounts[np.minimum(n, 3), of])[context]
        p = np.where(total > 0, (rest - kept + free * low) / np.maximum(total, 1), low)
        return np.bincount(doc, weights=own * np.log(p), minlength=docs)


def _runs(doc: np.ndarray, key: np.ndarray, docs: int) -> np.ndarray:
    """How many distinct keys each document has."""
    packed = np.sort(tb.keyed(doc, key))
    head = packed[np.r_[True, packed[1:] != packed[:-1]]] if len(packed) else packed
    return np.bincount((head >> tb.U(48)).astype(np.int64), minlength=docs)


def base_measures(block: np.ndarray, offsets: np.ndarray, w: tb.Words) -> dict[str, np.ndarray]:
    """n_words, word_chars, n_symbols, n_dup_lines and n_repeat_words of each document of a block."""
    docs = len(offsets) - 1

    def per_doc(mask: np.ndarray) -> np.ndarray:
        total = np.concatenate(([0], np.cumsum(mask, dtype=np.int64)))
        return total[offsets[1:]] - total[offsets[:-1]]

    inside = ~tb.IS_SPACE[block]
    out = {"n_words": w.n.astype(np.int64), "word_chars": per_doc(inside & ((block & 0xC0) != 0x80)), "n_symbols": per_doc(_SYMBOL[block])}
    # lines: from a document's start or the byte after \n up to the next \n
    breaks = np.flatnonzero(block == 10)
    filled = offsets[:-1][np.diff(offsets) > 0]
    starts = np.unique(np.concatenate((filled, breaks + 1)))
    starts = starts[starts < len(block)]
    n_dup = np.zeros(docs, np.int64)
    if len(starts):
        code = tb.BYTE_CODE[block]
        code[breaks] = 0
        line = tb.segment_hash(code, starts)
        with_word = np.add.reduceat(inside.astype(np.int64), starts) > 0
        doc = np.searchsorted(offsets, starts, side="right") - 1
        doc, line = doc[with_word], line[with_word]
        n_dup = np.bincount(doc, minlength=docs) - _runs(doc, line, docs)
    out["n_dup_lines"] = n_dup
    at, h = tb.windows(w, 3)
    covered = np.zeros(len(w.hash), dtype=bool)
    if len(at):
        key = tb.keyed(w.doc[at], h)
        ordered = np.sort(key)
        twice = np.unique(ordered[1:][ordered[1:] == ordered[:-1]])
        if len(twice):
            place = np.minimum(np.searchsorted(twice, key), len(twice) - 1)
            hit = at[twice[place] == key]
            for k in range(3):
                covered[hit + k] = True
    out["n_repeat_words"] = np.bincount(w.doc[covered], minlength=docs).astype(np.int64)
    return out


_MEASURES = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


def _score_with(shards: list, rest: tuple[str, ...]):
    def looked_up(held: list[tuple], arrays) -> None:
        for part in arrays:
            shard = part.value
            for _, total, names, lang, grams in held:
                total += shard.score(names, lang, *grams, len(total))
            if len(arrays) > 1:  # the next shard takes its place in this worker
                del shard
                part.__dict__.pop("_value", None)

    @tb.releasing
    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            held = []
            last = 0
            for i, j, block, offsets, lang, names in _each_block(batch):
                w = tb.words(block, offsets)
                cols = base_measures(block, offsets, w)
                total, places = np.zeros(j - i), np.zeros(j - i, np.int64)
                if len(w.hash):
                    places = np.bincount(w.doc, weights=w.end - w.start + 1, minlength=j - i).astype(np.int64)
                columns = [batch.column("doc_id")[i:j], batch.column("lang")[i:j], *(batch.column(c)[i:j] for c in rest), *(pa.array(cols[x]) for x in _MEASURES), pa.array(places)]
                held.append((columns, total, names, lang, _doc_grams(block, w)))
                last = j
                if len(shards) > 1 and last < batch.num_rows:
                    continue  # each shard is read once a batch
                looked_up(held, shards)
                for columns, total, *_ in held:
                    yield pa.RecordBatch.from_arrays([*columns, pa.array(total)], names=["doc_id", "lang", *rest, *_MEASURES, "places", "logp"])
                held = []

    return score


def model_shards(model: DataFrame, entries: int) -> list:
    """The model's shards as broadcasts of SortedShard; the driver holds one at a time."""
    spark = model.sparkSession
    n = model.count()
    parts = max(1, -(-n // entries))
    if parts > 1:
        model = cut(model.repartitionByRange(parts, F.col("lang"), F.shiftright("gram", int(RANGE))).withColumn("shard", F.spark_partition_id()))
    out = []
    for k in range(parts):
        own = model.where(F.col("shard") == k) if parts > 1 else model
        discounts = own.groupBy("lang").agg(*(F.min(d).alias(d) for d in ("d1", "d2", "d3"))).toArrow()
        place = {x: i for i, x in enumerate(discounts["lang"].to_pylist())}
        slices, pieces = -(-min(n, 2 * entries) // SLICE), []
        for i in range(slices):
            got = own.where(F.pmod(F.xxhash64("lang", "gram"), F.lit(slices)) == i).select("lang", "gram", "n", "low", "total", "free").toArrow().combine_chunks()
            lang = pa.array([], pa.int32()).dictionary_encode() if not got.num_rows else got["lang"].chunk(0).dictionary_encode()
            at = np.array([place[x] for x in lang.dictionary.to_pylist()], np.int64)
            pieces.append({"lang": at[lang.indices.to_numpy()] if got.num_rows else np.zeros(0, np.int64)} | {c: got[c].to_numpy() for c in ("gram", "n", "low", "total", "free")})
            del got, lang
        shard = spark.sparkContext.broadcast(SortedShard(pieces, discounts))
        shard.__dict__.pop("_value", None)  # it is in the broadcast's file; the driver needn't hold it
        out.append(shard)
        tb.release()
    return out


def score_documents(docs: DataFrame, rules: QualityRules = QualityRules(), rest: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, lang, the columns `rest`, the base measures, places (predicted bytes) and logp (their summed log probability)."""
    model = cut(kneser_ney(cut(count_ngrams(docs))))
    carried = "".join(f", {c} {docs.schema[c].dataType.simpleString()}" for c in rest)
    schema = f"doc_id long, lang string{carried}, " + ", ".join(f"{x} long" for x in _MEASURES) + ", places long, logp double"
    return docs.select("doc_id", "text", "lang", *rest).mapInArrow(_score_with(model_shards(model, rules.shard_entries), rest), schema)


STEPS = 256  # steps of log perplexity in one unit, for the bands


def bands(scored: DataFrame, rules: QualityRules = QualityRules()) -> DataFrame:
    """lang, low, high: the kept interval of log perplexity a word. One row a language; computed exactly from
    a histogram of log perplexity whose size does not grow with the number of documents."""
    bins = scored.where(~_base_failed(rules) & (F.col("places") > 0)).groupBy(F.coalesce("lang", F.lit("")).alias("lang"), F.round(-F.col("logp") / F.col("n_words") * STEPS).cast("long").alias("bin")).agg(F.count("*").alias("n"))

    def weighted_median(df: DataFrame, value: str, name: str) -> DataFrame:
        order = Window.partitionBy("lang").orderBy(value)
        whole = Window.partitionBy("lang")
        c = df.groupBy("lang", value).agg(F.sum("n").alias("n")).withColumn("upto", F.sum("n").over(order)).withColumn("all", F.sum("n").over(whole))
        return c.where(F.col("upto") * 2 >= F.col("all")).groupBy("lang").agg(F.min(value).alias(name))

    bins = cut(bins)
    middle = weighted_median(bins, "bin", "middle")
    off = bins.join(F.broadcast(middle), "lang").withColumn("off", F.abs(F.col("bin") - F.col("middle")))
    spread = weighted_median(off, "off", "spread")
    one = F.greatest(F.col("spread") / STEPS * 1.4826, F.lit(rules.min_spread))
    return middle.join(spread, "lang").select("lang", (F.col("middle") / STEPS - one * rules.below).alias("low"), (F.col("middle") / STEPS + one * rules.above).alias("high"))


def _base_failed(rules: QualityRules) -> Column:
    return (F.col("n_words") < rules.min_words) | (100 * F.col("n_repeat_words") > rules.repeat_percent * F.col("n_words"))


def judge(docs: DataFrame, rules: QualityRules = QualityRules(), rest: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, perplexity and the columns `rest`, one row for
    each row of docs."""
    bounded_batches(docs.sparkSession)
    scored = cut(score_documents(docs, rules, rest))
    limits = cut(bands(scored, rules)).withColumnRenamed("lang", "band_lang")  # one row a language
    off = -F.col("logp") / F.col("n_words")
    return (
        scored.join(F.broadcast(limits), F.coalesce("lang", F.lit("")) == F.col("band_lang"), "left")
        .withColumn("base_failed", _base_failed(rules))
        .select(
            "doc_id", *_MEASURES, "base_failed",
            F.when(F.col("base_failed"), False).otherwise(F.coalesce(off.between(F.col("low"), F.col("high")), F.lit(True))).alias("kept"),
            F.when(F.col("places") > 0, F.exp(-F.col("logp") / F.col("places"))).alias("perplexity"), *rest,
        )
    )


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the rows that the rules keep, with their own columns. Each row is judged by its own text and language, also
    where rows share a doc_id."""
    keys = F.xxhash64("doc_id", "text", "lang"), F.xxhash64("lang", "text", F.lit(1), "doc_id")
    marked = docs.select("doc_id", "text", "lang", keys[0].alias("k1"), keys[1].alias("k2"))
    good = judge(marked, rest=("k1", "k2")).where("kept").select("k1", "k2").distinct()
    return docs.join(good, (keys[0] == good["k1"]) & (keys[1] == good["k2"]), "left_semi")
