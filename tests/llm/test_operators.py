"""The training-data operators against brute force, on small fixtures with nulls, empty texts, copies and ties."""

import collections
import hashlib
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest

from setscout.llm import bpe, embeddings, neardup, packing, preferences, quality, sharding, suffixes, url_rules
from setscout.llm import textblock as tb
from setscout.llm.bulk_bpe import BulkEncoder

DOC = "doc_id long, text string, lang string, source string, extra string"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def rows():
    rng = np.random.default_rng(5)
    vocab = ["".join(rng.choice(list("abcdeéfgh "), rng.integers(2, 7))).replace(" ", "") or "a" for _ in range(200)]
    base = [" ".join(rng.choice(vocab, rng.integers(5, 120))) for _ in range(30)]
    texts = base + [None, "", " \n\t", "x", "A b c", base[0], base[0], base[1] + " tail words here", base[2][:200] + " " + base[3][:200], "\n".join(base[4].split(" ")[:40] * 3)]
    return [(i, t, None if i % 9 == 0 else "en", "s", "e") for i, t in enumerate(texts)]


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, DOC)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOC)


def test_quality_measures(docs, rows):
    got = {r.doc_id: r for r in quality.judge(docs).collect()}
    assert len(got) == len(rows)
    for i, t, *_ in rows:
        w = WORD.findall(t or "")
        seen, dup = set(), 0
        for line in (t or "").split("\n"):
            if WORD.search(line):
                dup += line in seen
                seen.add(line)
        tri = collections.Counter(tuple(w[k : k + 3]) for k in range(len(w) - 2))
        cover = {k + d for k in range(len(w) - 2) if tri[tuple(w[k : k + 3])] > 1 for d in range(3)}
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (len(w), sum(map(len, w)), sum((t or "").count(c) for c in quality.SYMBOLS), dup, len(cover))
        assert r.base_failed == (len(w) < 50 or 100 * len(cover) > 50 * len(w))


def test_any_number_of_shards_gives_one_result(docs):
    a, b = ({r.doc_id: (r.kept, round(r.perplexity or 0, 4)) for r in quality.judge(docs, quality.QualityRules(shard_entries=n)).collect()} for n in (10**6, 400))
    assert a == b


def test_perplexity_equals_a_plain_model(docs, rows):
    """Modified Kneser-Ney over byte 5-grams, written out with dictionaries, each text without its own highest-order counts."""
    order = quality.ORDER
    grams = lambda t: [(b" " * (order - 1) + x)[k : k + order] for x in [b"".join(w.encode() + b" " for w in WORD.findall(t or ""))] for k in range(len(x))]
    got = {r.doc_id: r.perplexity for r in quality.judge(docs).collect()}
    for lang in {r[2] for r in rows}:
        own = [(i, t) for i, t, x, *_ in rows if x == lang]
        counts = {order: collections.Counter(g for t in {t for _, t in own if t} for g in grams(t))}
        for k in range(order - 1, 0, -1):
            counts[k] = collections.Counter(g[1:] for g in counts[k + 1])
        discount, prob = {}, {b"": 1 / 256}
        for k in range(1, order + 1):
            t = [sum(v == i for v in counts[k].values()) for i in range(5)]
            d = [i - (i + 1) * t[1] / (t[1] + 2 * t[2]) * t[i + 1] / t[i] if min(t[1:]) else i / 2 for i in (1, 2, 3)]
            discount[k] = [0, *(min(max(x, 0.05), i) for i, x in enumerate(d, 1))]
            total, free = collections.Counter(), collections.Counter()
            for g, v in counts[k].items():
                total[g[:-1]] += v
                free[g[:-1]] += discount[k][min(v, 3)]
            if k < order:
                prob |= {g: (v - discount[k][min(v, 3)] + free[g[:-1]] * prob[g[1:]]) / total[g[:-1]] for g, v in counts[k].items()}
        for i, text in own:
            mine = collections.Counter(grams(text))
            logp = 0.0
            for g, m in mine.items():
                others = {h: v - mine[h] for h, v in counts[order].items() if h[:-1] == g[:-1]} if m else {}
                total_left = sum(others.values())
                d = discount[order]
                low = prob[g[1:]]
                p = (others[g] - d[min(others[g], 3)] + sum(d[min(v, 3)] for v in others.values()) * low) / total_left if total_left else low
                logp += m * np.log(p)
            assert (got[i] is None) if not mine else np.isclose(got[i], np.exp(-logp / sum(mine.values())))


def test_bands_part_poor_from_clean_texts(spark):
    from pyspark.sql import functions as F

    d = "/root/testdata/sf0.01"
    judged = quality.judge(spark.read.parquet(f"{d}/documents.parquet")).where(~F.col("base_failed"))
    got = collections.Counter((r.quality, r.kept) for r in judged.join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").select("quality", "kept").collect())
    assert got[0, False] > 0.7 * (got[0, False] + got[0, True])
    assert got[1, False] < 0.06 * (got[1, False] + got[1, True])


def ordered_texts():
    rng = np.random.default_rng(8)
    vocab = ["".join(rng.choice(list("abcdefghij"), 4)) for _ in range(80)]
    follow = [rng.choice(80, 2, replace=False) for _ in vocab]
    texts = []
    for _ in range(80):
        at, out = int(rng.integers(80)), []
        for _ in range(150):
            out.append(vocab[at])
            at = int(follow[at][rng.integers(2)])
        texts.append(out)
    return texts, rng


def test_word_salad_is_rejected(spark):
    texts, rng = ordered_texts()
    salad = [" ".join(rng.permutation(t)) for t in texts[:4]]
    df = spark.createDataFrame([(i, t, "en", "s", "e") for i, t in enumerate([" ".join(t) for t in texts] + salad)], DOC)
    got = {r.doc_id: r for r in quality.judge(df, quality.QualityRules(repeat_percent=100)).collect()}
    assert all(not got[len(texts) + i].kept and got[len(texts) + i].perplexity > got[i].perplexity for i in range(4))
    assert sum(got[i].kept for i in range(len(texts))) > 70


def test_copies_count_once_and_own_counts_not_at_all(spark):
    texts, _ = ordered_texts()
    rows = [(i, " ".join(t), "en", "s", "e") for i, t in enumerate(texts[:20])]
    n = len(rows)
    alone, copied = ({r.doc_id: r.perplexity for r in quality.judge(spark.createDataFrame(x, DOC)).collect()} for x in (rows, rows + [(n + i, *rows[0][1:]) for i in range(30)]))
    assert all(np.isclose(copied[i], alone[i]) for i in range(n)) and all(np.isclose(copied[n + i], alone[0]) for i in range(30))
    text = "zyx wvu tsr " * 3
    one = quality.judge(spark.createDataFrame([(0, text, "en", "s", "e")], DOC)).first()
    model = quality.kneser_ney(quality.count_ngrams(spark.createDataFrame([(0, text, "en", "s", "e")], DOC))).collect()
    mean = sum(r.n * np.log(r.low) for r in model) / sum(r.n for r in model)
    assert np.isclose(one.perplexity, np.exp(-mean))  # every n-gram is its own, so all fall to the lower order


def test_tokens_and_decoding(docs, rows):
    tokenizers = pytest.importorskip("tokenizers")
    t = tokenizers.Tokenizer.from_file(bpe.vocabulary())
    got = {r.doc_id: r for r in bpe.encode_decode(docs).collect()}
    for i, text, *_ in rows:
        ids = t.encode(text or "", add_special_tokens=False).ids
        assert got[i].ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert got[i].decoded_sha256 == hashlib.sha256(t.decode(ids, skip_special_tokens=False).encode()).hexdigest()


@pytest.mark.parametrize("word", ["lll", "llll", "lllll", "don't", "I'LL", "<|endoftext|>x", "x́", "ẞİ", "中1²!?", "a b", "\x00\x1c"])
def test_automaton_equals_the_library(word):
    tokenizers = pytest.importorskip("tokenizers")
    t = tokenizers.Tokenizer.from_file(bpe.vocabulary())
    assert list(bpe._encoder(bpe.Encoder, bpe.vocabulary()).word(word)) == t.encode(word, add_special_tokens=False).ids


def test_words_in_bulk_equal_the_library():
    t = pytest.importorskip("tokenizers").Tokenizer.from_file(bpe.vocabulary())
    encoder = BulkEncoder(bpe.vocabulary())
    texts = ["", " ", "Ünï Ärger ß × ÷ a×b 12ab3 don't !!?? <|endoftext|> x ÀÉÖ Þþ ÿ", "aaaaaaaaaaa lllllll a_b-c ABC123def", "x" * 40 + " é" * 9 + " É é «É» 中1² ẞİ"]
    for _ in range(2):  # the second time from the table
        data, offsets = tb.raw(pa.array(texts))
        ids, count = encoder.tokens(data, tb.words(data, offsets))
        end = np.cumsum(count)
        assert [ids[b - n : b].tolist() for b, n in zip(end, count, strict=True)] == [t.encode(x, add_special_tokens=False).ids for x in texts]


def test_shards(docs, rows):
    got = sharding.shard(docs, 7).collect()
    sizes = collections.Counter(r.shard for r in got)
    assert len(got) == len(rows) and max(sizes.values()) - min(sizes.values()) <= 1
    assert all(sorted(r.slot for r in got if r.shard == s) == list(range(n)) for s, n in sizes.items())
    size = {i: len((t or "").encode()) + 8 for i, t, *_ in rows}
    assert all(r.size == size[r.doc_id] and r.text_crc32 == zlib.crc32((rows[r.doc_id][1] or "").encode()) for r in got)
    again = sharding.shard(docs.repartition(5), 7).collect()
    assert sorted(again) == sorted(got)


def test_permutation(spark):
    from pyspark.sql import functions as F

    for n in (1, 2, 3, 7, 10, 1000):
        assert sorted(r[0] for r in spark.range(n).select(sharding.feistel(F.col("id"), n, 3)).collect()) == list(range(n))


def groups(n, edges):
    root = list(range(n))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return [find(x) for x in range(n)]


def test_embeddings(spark):
    rng = np.random.default_rng(1)
    v = rng.normal(size=(60, 8))
    v[20:30] = v[0] + rng.normal(size=(10, 8)) * 0.1
    v[30:34] = v[1] * 3
    rows = [(i, [float(np.float32(x)) for x in r], 0) for i, r in enumerate(v)] + [(60, None, 0), (61, [0.0] * 8, 0), (62, [1.0, None] + [0.0] * 6, 0), (63, [float("nan")] * 8, 0), (64, [1.0, 2.0], 0)]
    got = {r.vec_id: r for r in embeddings.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int"), group_rows=16).collect()}
    u = v.astype(np.float32).astype(float)
    u /= np.linalg.norm(u, axis=1)[:, None]
    m = u @ u.T >= 0.9
    np.fill_diagonal(m, False)
    want = groups(60, zip(*np.nonzero(m)))
    assert [got[i].n_links for i in range(60)] == m.sum(1).tolist() and [got[i].component_id for i in range(60)] == want
    assert all(got[i].n_links == 0 and got[i].kept for i in range(60, 65))


def test_embeddings_in_many_groups(spark):
    """Clusters, copies of one vector and noise over many groups: the links are those of all pairs, and most pairs of groups never meet."""
    rng = np.random.default_rng(9)
    centre = rng.normal(size=(12, 16))
    v = np.concatenate([centre[rng.integers(0, 12, 500)] + rng.normal(size=(500, 16)) * rng.choice([0.1, 0.25, 0.6], (500, 1)), np.repeat(centre[:1], 150, axis=0), rng.normal(size=(150, 16))]).astype(np.float32)
    rows = [(i, [float(x) for x in r], 0, 1, 2) for i, r in enumerate(v)]
    got = {r.vec_id: r for r in embeddings.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<float>, g int, a int, b int"), group_rows=40).collect()}
    u = v.astype(float)
    u /= np.linalg.norm(u, axis=1)[:, None]
    m = u @ u.T >= 0.9
    np.fill_diagonal(m, False)
    assert m.sum() > 10_000 and [got[i].n_links for i in range(len(v))] == m.sum(1).tolist()
    assert [got[i].component_id for i in range(len(v))] == groups(len(v), zip(*np.nonzero(m)))
    lead = (u @ np.linalg.eigh(u.T @ u)[1][:, ::-1])[:, : embeddings.LEADING]
    boxes = embeddings.Boxes(lead, 1.0, 40)
    g = boxes.groups(lead, np.arange(len(lead)))
    for k in range(lead.shape[1]):
        boxes.bounds = boxes.bounds if k else (np.full((boxes.size, lead.shape[1]), np.inf), np.full((boxes.size, lead.shape[1]), -np.inf))
        np.minimum.at(boxes.bounds[0][:, k], g, lead[:, k])
        np.maximum.at(boxes.bounds[1][:, k], g, lead[:, k])
    met = [len(boxes.partners(k, 0.9)) for k in range(boxes.size)]
    assert len(met) >= 20 and sum(met) < 0.7 * len(met) ** 2


def test_near_duplicates(docs, rows):
    sets = []
    for _, t, *_ in rows:
        w = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))
        sets.append({tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set()))
    edges = [(a, b) for a in range(len(sets)) for b in range(a + 1, len(sets)) if sets[a] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b])]
    got = {r.doc_id: r for r in neardup.near_duplicates(docs).collect()}
    assert [got[i].n_shingles for i in range(len(sets))] == list(map(len, sets))
    assert [got[i].component_id for i in range(len(sets))] == groups(len(sets), edges)


def test_suffix_dedup(docs, rows):
    first, want = {}, {}
    raw = [(t or "").encode() for _, t, *_ in rows]
    for i, b in enumerate(raw):
        for p in range(len(b) - 49):
            first.setdefault(b[p : p + 50], i)
    got = {r.doc_id: r for r in suffixes.dedup(docs, least_chunks=3).collect()}
    for i, b in enumerate(raw):
        gone = np.zeros(len(b), bool)
        for p in range(len(b) - 49):
            if first[b[p : p + 50]] < i:
                gone[p : p + 50] = True
        spans = int((gone[1:] & ~gone[:-1]).sum() + gone[:1].sum())
        kept = bytes(x for x, g in zip(b, gone) if not g)
        assert (got[i].n_bytes, got[i].n_removed, got[i].n_spans, got[i].kept_sha256) == (len(b), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest())


def test_loser_tree():
    runs = [sorted(x) for x in ([b"aa", b"ab", b"b"], [b"a", b"ab", b"abc"], [], [b"b", b"ba"])]
    coded = [(r, suffixes.front_code(r)[0]) for r in runs]
    order, common = suffixes.loser_tree_merge(coded)
    out = [runs[a][b] for a, b in order]
    assert out == sorted(x for r in runs for x in r)
    share = lambda x, y: next((k for k in range(min(len(x), len(y))) if x[k] != y[k]), min(len(x), len(y)))
    assert common[1:] == [share(x, y) for x, y in zip(out, out[1:])]
    assert suffixes.front_decode(*suffixes.front_code(out)) == out


def test_packing(docs, rows):
    tokenizers = pytest.importorskip("tokenizers")
    t = tokenizers.Tokenizer.from_file(bpe.vocabulary())
    got = packing.pack(docs, size=64).collect()
    for i, text, *_ in rows:
        ids = [*t.encode(text or "", add_special_tokens=False).ids, 0]
        mine = sorted((r for r in got if r.doc_id == i), key=lambda r: r.piece)
        assert [(r.start, r.length, r.ids_crc32) for r in mine] == [(s, len(ids[s : s + 64]), zlib.crc32(np.array(ids[s : s + 64], "<u4").tobytes())) for s in range(0, len(ids), 64)]
    for s in {r.sequence_id for r in got}:
        at = 0
        for r in sorted((r for r in got if r.sequence_id == s), key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 64


def test_urls(spark):
    urls = [None, "no scheme", "http://A.Example.com/en/7x", "http://b.com/en/1", "http://example.net/de/8?x", "http://www.casino.example.org/a", "http://x.org/", "x/cheap-pills", "a/torrent", "", "http://x.org/a?q=free-slots", "http://x.org/b/Free-Slots"]
    df = spark.createDataFrame([(i + 1, u, "h", "p", "r") for i, u in enumerate(urls)] + [(None, urls[5], "h", "p", "r")] * 2, "page_id long, url string, host string, path string, rule string")
    rows = url_rules.filter_urls(df).collect()
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in rows}
    assert len(rows) == len(urls) + 2 and got[None] == got[6]
    assert got[1] == got[2] == got[8] == got[10] == ("", "", None, "allow") and got[3] == ("a.example.com", "/en/7x", "example.com/en/7", "allow")
    assert got[9] == ("", "", None, "block")  # no host, but a pattern reads the whole
    assert got[4][2:] == ("com/en/", "block") and got[5][2:] == ("example.net/de/8", "block") and got[6][2:] == (None, "block")
    assert [got[k][3] for k in (7, 11, 12)] == ["allow", "allow", "block"]
    assert url_rules.filter_urls(df.limit(0)).count() == 0


def test_rules_are_fetched_by_their_rarest_token(spark):
    rules = url_rules.PATTERN_RULES
    assert len(rules) > 3000
    rng = np.random.default_rng(6)
    words = [*url_rules.TOPICS, *url_rules.QUALIFIERS, "blog", "news", "a1"]
    urls = ["http://" + "-".join(rng.choice(words, 2)) + ".example." + rng.choice(["org", "com"]) + "/" + "/".join("-".join(rng.choice(words, int(rng.integers(1, 3)))) for _ in range(2)) for _ in range(150)]
    df = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string")
    counts = url_rules.token_counts(df, rules)
    assert counts == {t: n for t, n in collections.Counter(t for u in urls for t in set(re.findall("[a-z0-9]+", u)) if any(t in r.tokens for r in rules)).items()}
    index = url_rules.RuleIndex(rules, counts)
    shared = collections.Counter(t for r in rules for t in r.tokens)
    assert all(k in index.by_token[min(r.tokens, key=lambda t: (counts.get(t, 0), shared[t], -len(t), t))] for k, r in enumerate(rules))
    ran, compiled = 0, [re.compile(r.pattern) for r in rules]
    for u in urls:
        want = next((r.verdict for r, c in zip(rules, compiled) if c.search(u)), None)
        verdict, n = index.verdict(u)
        assert verdict == want
        ran += n
    assert ran < 0.2 * len(urls) * len(rules)


def test_preferences(spark):
    df = spark.createDataFrame([(0, 0, "user", "q"), (0, 1, "assistant", "a"), (1, 0, "user", "q"), (1, 1, "assistant", None), (2, 0, "user", "z"), (None, 0, "user", "n")], "conv_id long, turn long, role string, text string")
    got = {r.pair_id: r for r in preferences.adjacent_pairs(df).collect()}
    assert got[0].n_prompt_turns == 1 and got[0].prompt == "<|user|>\nq\n<|end|>\n" and got[0].chosen[slice(*got[0].chosen_spans[0])] == "a"
    assert got[1].rejected == "" and got[1].n_prompt_turns == 0 and len(got) == 2


@pytest.mark.parametrize("run", [quality.judge, bpe.encode_decode, sharding.shard, neardup.near_duplicates, suffixes.dedup, packing.pack])
def test_empty_tables(empty, run):
    assert run(empty).count() == 0


def test_pipeline_stages(spark, docs):
    import corpus_pipeline

    df = docs.withColumn("n_chars", __import__("pyspark").sql.functions.length("text").cast("long"))
    for _, stage in corpus_pipeline.STAGES[:-1]:
        columns = df.columns
        df = stage(spark, df, "")
        assert df.columns == columns
    assert corpus_pipeline.STAGES[-1][1](spark, df, "").count() >= df.count()


@pytest.mark.parametrize("n", [40, 1000])
@pytest.mark.parametrize("mixed", [False, True])
def test_components_of_chains(spark, n, mixed):
    from setscout.llm.graph import components

    name = np.random.default_rng(n).permutation(n + 1).tolist() if mixed else list(range(n + 1))
    steps = []
    links = spark.createDataFrame([(name[i], name[i + 1]) for i in range(n)], "a long, b long").repartition(8)
    got = components(links, steps).collect()
    assert len(got) == len({r.node for r in got}) == n and all(r.component == 0 for r in got)
    assert len(steps) <= 2 * np.log2(n)
    steps = []  # no task may hold more than 16 links
    got = components(links, steps, run=16).collect()
    assert len(got) == len({r.node for r in got}) == n and all(r.component == 0 for r in got)
    assert 2 <= len(steps) <= 2 * np.log2(n)


def test_components_of_a_random_graph(spark):
    from setscout.llm.graph import components

    rng = np.random.default_rng(3)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 300, (170, 2))] + [(5, 5), (7, 9), (9, 7)]
    rows = [*edges, (None, 3), (4, None)]
    want = groups(300, edges)
    for run in (1 << 19, 8):
        got = {r.node: r.component for r in components(spark.createDataFrame(rows, "a long, b long").repartition(6), run=run).collect()}
        assert got == {i: w for i, w in enumerate(want) if i != w}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0
