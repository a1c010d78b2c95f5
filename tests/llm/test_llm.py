"""The training-data operators against plain Python on small inputs with nulls, ties, copies and long texts."""

import collections
import hashlib
import math
import zlib

import numpy as np
import pytest
from compare import connect, rows_of, sql_rows
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from logsift.llm import bytehash, decontaminate, fingerprint, lattice, lm_score, mixing, near_duplicates, registry, repeated_text, token_files, toxicity, url_filter, warc
from logsift.llm.elias_fano import EliasFano
from logsift.llm.scratch import new_path

RNG = np.random.default_rng(11)
VOCABULARY = ["".join(RNG.choice(list("abcdeé"), RNG.integers(2, 8))) for _ in range(300)]


def prose(n: int, seed: int) -> str:
    return " ".join(np.random.default_rng(seed).choice(VOCABULARY, n))


def texts() -> list:
    base = prose(120, 1)
    words = base.split()
    near = " ".join(words[:60] + ["other"] + words[61:])
    return [
        (5, base), (3, base), (9, near), (2, base.upper().replace(" ", "\n\t ")), (4, prose(80, 2)), (6, None), (7, ""), (8, " \n "), (10, "Ab"), (11, "ab"), (None, prose(90, 3)),
        (12, prose(30, 4) + " " + prose(60, 5)), (13, prose(40, 6) + " " + prose(60, 5)), (14, "x" * 1500), (15, prose(4000, 7)), (15, prose(4000, 7)), (16, "one. two, 'tis  don't\n\nend 　z <|endoftext|> é"),
    ]


SCHEMA = "doc_id long, text string, source string, score double, _row int, slice int, size int, key string, n int"


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, [None, "a", "b", "c"][k % 4], 0.5, 1, 2, 3, "k", 4) for k, (i, t) in enumerate(texts())]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def duck(small):
    return connect(small)


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_equals_sql(spark, duck, small, name):
    assert rows_of(registry.queries()[name](spark, small)) == sql_rows(duck, registry.oracle_sql()[name])


@pytest.mark.parametrize("name", [*sorted(registry.queries()), "pipeline"])
def test_empty_tables(spark, tmp_path, name):
    import __spark_entry__ as entry

    for t, schema in (("documents", "doc_id long, text string, lang string, source string, n_chars long"), ("labels", "doc_id long, quality int, toxic int"), ("pages", "page_id long, url string, html string"), ("benchmark", "item_id long, text string")):
        spark.createDataFrame([], schema).write.parquet(f"{tmp_path}/{t}.parquet")
    assert entry.queries()[name](spark, str(tmp_path)).count() == 0


# ---------------------------------------------------------------- shared parts


@settings(max_examples=60, deadline=None)
@given(st.lists(st.text(alphabet="aB é\n\t.", max_size=40), max_size=6))
def test_words_and_shingles(parts):
    raw = [p.encode() for p in parts]
    w = bytehash.Words(raw)
    flat = [x for p in raw for x in p.lower().split()]
    assert [w.buf[a:b] for a, b in zip(w.start, w.end)] == flat
    assert len({*zip(flat, w.hash.tolist())}) == len(set(flat))
    for p, s in zip(raw, w.shingles(3)):
        x = p.lower().split()
        want = {tuple(x[k : k + 3]) for k in range(max(1, len(x) - 2))} if x else set()
        assert len(s) == len(want)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 10**6), max_size=700).map(sorted))
def test_elias_fano(values):
    e = EliasFano.from_bytes(EliasFano.build(values).to_bytes())
    assert e.all().tolist() == values and [e.select(k) for k in range(0, len(values), 7)] == values[::7]
    if len(values) > 50:
        assert len(e.to_bytes()) * 8 < len(values) * (4 + math.log2(1 + values[-1] / len(values))) + 400


# ---------------------------------------------------------------- 1 fingerprints


def test_entropy_levels():
    raw = bytes(RNG.integers(97, 103, 300, dtype=np.uint8))
    want = [-sum(c / 32 * math.log2(c / 32) for c in collections.Counter(raw[k : k + 32]).values()) for k in range(len(raw) - 31)]
    assert np.abs(fingerprint.levels(np.frombuffer(raw, np.uint8)) - np.array(want) * 200).max() <= 0.51


def test_fingerprints(docs):
    rows = sorted(texts(), key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    got = sorted(fingerprint.fingerprints(docs).collect(), key=lambda r: (r["doc_id"] is not None, r["doc_id"] or 0))
    assert len(got) == len(rows)
    by_text = collections.defaultdict(set)
    for (i, t), following, r in zip(rows, rows[1:] + rows[:1], got):
        t, f = t or "", following[1] or ""
        half = len(t) // 2
        e = t[: len(t) - half] + f[:half]
        assert (r["doc_id"], r["n_chars"], r["edited_sha256"]) == (i, len(t), hashlib.sha256(e.encode()).hexdigest())
        by_text[t].add(r["fingerprint"])
        by_text[e].add(r["edited_fingerprint"])
        assert 0 <= r["near_edited"] <= 1 and 0 <= r["near_next"] <= 1
        assert r["near_edited"] == fingerprint.likeness(fingerprint.of_text(r["fingerprint"]), fingerprint.of_text(r["edited_fingerprint"]))
    assert all(len(v) == 1 for v in by_text.values())
    long = next(r for r in got if r["doc_id"] == 4)
    assert long["near_edited"] > 0.25 > long["near_next"]


# ---------------------------------------------------------------- 2 decontamination


def test_decontamination(spark, docs):
    words = prose(60, 5).split()
    items = [(1, " ".join(words[:25])), (10, "AB"), (2, None), (3, "…"), (4, " ".join(words[5:14])), (7, "not there at all")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    want = {}
    for i, t in texts():
        w = decontaminate.words_of((t or "").encode())
        hit, who = set(), set()
        for item, s in items:
            for p in decontaminate.windows(decontaminate.words_of((s or "").encode())):
                for k in range(len(w) - len(p) + 1):
                    if w[k : k + len(p)] == p:
                        hit |= set(range(k, k + len(p)))
                        who.add(str(item))
        want[i] = (len(w), len(hit), sorted(who))
    for most in (10**6, 1500, 400):  # one block, several blocks, an item in several pieces
        assert len(list(decontaminate.blocks(bench, most))) >= 10**6 // most / 2000
        got = decontaminate.find(docs, bench, most=most).collect()
        assert len(got) == len(texts())
        for r in got:
            assert (r["n_words"], sum(h["last"] - h["first"] + 1 for h in r["hits"]), r["items"]) == want[r["doc_id"]]
            text = dict(texts())[r["doc_id"]] or ""
            for h, s in zip(r["hits"], r["spans"]):
                assert len(decontaminate.words_of(text[s["begin"] : s["end"]].encode())) == h["last"] - h["first"] + 1
    assert want[12][1] >= 25 and want[10] == (1, 1, ["10"])


def test_large_benchmarks_are_passes_of_bounded_size(spark):
    items = [(k, prose(400, 7000 + k)) for k in range(40)]
    docs = spark.createDataFrame([(k, prose(300, k) + " " + " ".join(items[k][1].split()[100 + k : 115 + k])) for k in range(40)], "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id long, text string")
    parts = list(decontaminate.blocks(bench, 100_000))
    sizes = [sum(min(10, len(w)) * sum(len(x) + 1 for x in w) for _, w in b) for b in parts]
    assert len(parts) > 3 and max(sizes) <= 100_000 + 1000
    one, more = (sorted((r["doc_id"], r["hits"], r["items"]) for r in decontaminate.find(docs, bench, most=m).collect()) for m in (10**9, 100_000))
    assert one == more and all(str(i) in who for i, _, who in one)


# ---------------------------------------------------------------- 3 near duplicates


def test_near_duplicates(spark, docs):
    rng = np.random.default_rng(3)
    base = prose(60, 20).split()
    more = [(100 + k, " ".join(w if rng.random() > 0.04 else f"z{k}{j}" for j, w in enumerate(base))) for k in range(60)]
    both = docs.select("doc_id", "text").union(spark.createDataFrame(more, "doc_id long, text string"))
    rows = texts() + more
    sets = {}
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    root = {i: i for i in sets if i is not None}
    find = lambda x: x if root[x] == x else find(root[x])
    ids = sorted(root)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    got = near_duplicates.classes(both).collect()
    assert len(got) == len(rows)
    for r in got:
        i = r["doc_id"]
        assert (r["n_shingles"], r["component_id"], r["kept"]) == (len(sets[i]), find(i) if i is not None else None, i is None or find(i) == i)
    assert find(9) == find(5) == 3 and len({find(100 + k) for k in range(60)}) > 1


def test_near_duplicates_with_a_repeated_id(spark):
    w = prose(100, 50).split()
    a, b = prose(90, 51), " ".join(w)
    near_b, near_a = " ".join([*w[:99], "q"]), a + " q"
    for rows in ([(1, a), (1, b), (4, near_b), (5, near_a)], [(1, b), (1, a), (4, near_b), (5, near_a)], [(7, a), (7, b), (4, near_b), (5, near_a), (5, None)]):
        got = near_duplicates.classes(spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)).collect()
        want = sorted((i, 0 if t is None else len(t.split()) - 4, 5 if t is None else min(rows[0][0], 4 if t in (b, near_b) else 5)) for i, t in rows)
        assert sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in got) == want
        assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in got)


def test_large_buckets_are_dealt_to_several_tasks(spark, docs, monkeypatch):
    # members below 75 % of each other in common buckets, a few linked: neither lots nor sides may lose a link
    monkeypatch.setattr(near_duplicates, "SIDE", 7)
    monkeypatch.setattr(near_duplicates, "MEETINGS", 0)
    test_near_duplicates(spark, docs)


def test_recall_of_pairs_at_the_limit():
    # 400 pairs of sets at a similarity of 0.75 to 0.78: bands and sketches let all of them pass
    rng, lost = np.random.default_rng(9), 0
    for k in range(400):
        n, both = 800, int(800 * 0.75 + k % 24)
        x = bytehash.mix(np.arange(n, dtype=np.uint64) + np.uint64(int(rng.integers(1, 2**50))))
        only = (n - both) // 2
        u, v = near_duplicates.min_hashes(np.sort(x[: both + only])), near_duplicates.min_hashes(np.sort(np.concatenate([x[:both], x[both + only :]])))
        near = int(np.bitwise_count((near_duplicates.odd_sketch(u) ^ near_duplicates.odd_sketch(v)).view(np.uint64)).sum()) < near_duplicates.UNLIKE
        lost += not (near and (near_duplicates.band_keys(u) == near_duplicates.band_keys(v)).any())
    assert lost == 0


def test_odd_sketches_estimate_similarity():
    a = np.arange(1000, dtype=np.uint64)
    x = bytehash.mix(a)
    for share in (0.6, 0.8, 0.95):
        n = int(1000 * 2 * share / (1 + share))
        y = np.concatenate([x[:n], bytehash.mix(a[: 1000 - n] + np.uint64(5000))])
        s = [near_duplicates.odd_sketch(near_duplicates.min_hashes(np.sort(v))) for v in (x, y)]
        assert abs(near_duplicates.estimate(int(np.bitwise_count((s[0] ^ s[1]).view(np.uint64)).sum())) - share) < 0.17


# ---------------------------------------------------------------- 4 toxicity


def test_toxicity(spark):
    rng = np.random.default_rng(4)
    bad = ["grimlok", "vextor", "snarfle", "blorch"]
    rows = []
    for k in range(400):
        w = prose(80, 1000 + k).split()
        if k % 4 == 0:
            for _ in range(4):
                w.insert(int(rng.integers(0, len(w))), str(rng.choice(bad)))
        rows.append((k, " ".join(w), int(k % 4 == 0)))
    docs = spark.createDataFrame([(i, t) for i, t, _ in rows] + [(900, None), (901, ""), (None, "plain words")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, y) for i, _, y in rows] + [(1, None)], "doc_id long, toxic int")
    model = toxicity.fit(docs, labels)
    got = {r["doc_id"]: r["score"] for r in toxicity.scored(docs, model).collect()}
    held = [(got[i], y) for i, _, y in rows if zlib.crc32(str(i).encode()) % 5 == 0]
    assert np.mean([(s >= 0.5) == (y == 1) for s, y in held]) > 0.95 and all(0 <= s <= 1 for s in got.values())
    assert got[900] == got[901] < 0.5
    again = toxicity.fit(docs.repartition(7), labels)
    assert again == model
    none = toxicity.fit(docs, labels.where("toxic = 0"))
    assert {r["score"] for r in toxicity.scored(docs, none).collect()} == {0.0}


def test_windows_are_compressed_as_said(spark):
    import zstandard as z

    ordinary = [prose(60, k).encode() for k in range(80)]
    toxic = [(prose(40, 500 + k) + " grimlok vextor " + prose(20, k)).encode() for k in range(80)]
    base, both = toxicity.dictionaries(toxic, ordinary)
    assert both.startswith(base) and b"grimlok" in both and b"grimlok" not in base
    model = toxicity.learnt([ordinary, toxic], 0.5)
    text = (prose(50, 9) + " grimlok " + prose(7, 3)).encode()
    words = text.lower().split()

    def length(content, window):
        d = z.ZstdCompressionDict(content, dict_type=z.DICT_TYPE_RAWCONTENT)
        how = z.ZstdCompressionParameters(min_match=4, strategy=z.STRATEGY_BTLAZY2, window_log=16, hash_log=14, chain_log=14, search_log=5, target_length=64, write_content_size=False, write_checksum=False, write_dict_id=False, format=z.FORMAT_ZSTD1_MAGICLESS)
        out = z.ZstdCompressor(dict_data=d, compression_params=how).compress(toxicity.HEAD + window + toxicity.TAIL)
        assert z.ZstdDecompressor(dict_data=d, format=z.FORMAT_ZSTD1_MAGICLESS).decompress(out, max_output_size=1000) == toxicity.HEAD + window + toxicity.TAIL
        return len(out)

    parts = [b" " + b" ".join(words[k : k + 3]) + b" " for k in range(0, len(words), 3)]
    d = [length(model["content"][0], w) - length(model["content"][1], w) for w in parts]
    want = np.log1p([len(d), *(sum(x >= k for x in d) for k in toxicity.LEVELS)])
    assert np.array_equal(toxicity.Distance(*model["content"]).profile(text), want) and max(d) >= 3
    w = np.array(model["weights"])
    assert np.isclose(toxicity.scorer(model)(text), 1 / (1 + np.exp(-(w[0] + w[1:] @ want))))


def test_toxicity_of_odd_rows(spark):
    ordinary = [prose(60, k).encode() for k in range(80)]
    toxic = [(prose(40, 500 + k) + " grimlok vextor " + prose(20, k)).encode() for k in range(80)]
    model = toxicity.learnt([ordinary, toxic], 0.5)
    long = "x" * 3_000_000 + " " + prose(200_000, 1)  # one very long word, very many words
    rows = [(1, long, 0.1, "a"), (2, "Grimlok\nVEXTOR " * 30, 0.1, "b"), (2, "Grimlok\nVEXTOR " * 30, 0.2, "c"), (None, None, None, None), (3, "", 0.0, "d")]
    got = toxicity.scored(spark.createDataFrame(rows, "doc_id long, text string, score double, toxic string"), model, "_s").collect()
    of = {r["toxic"]: r["_s"] for r in got}
    assert of["b"] == of["c"] > 0.5 > of[None] == of["d"] and len(got) == 5 and 0 <= of["a"] <= 1 and got[0].asDict().keys() == {"doc_id", "text", "score", "toxic", "_s"}
    empty = toxicity.fit(spark.createDataFrame([], "doc_id long, text string"), spark.createDataFrame([], "doc_id long, toxic int"))
    assert toxicity.scorer(empty)(b"anything") == 0.0


# ---------------------------------------------------------------- 5 URL filters


def test_url_rules(spark):
    urls = ["http://a.example.org/en/12?x", "https://EXAMPLE.ORG/es/", "http://example.org", "ftp://x.com/de/1", "http://x.com/fr/#a", "nonsense", None, "http://x.net/ads/1", "http://badorg/", "http://x.org.net/", "http://x.org/en/1", "http://x.com/DE/"]
    pages = spark.createDataFrame([(k, u, 1) for k, u in enumerate(urls + urls[:2])], "page_id long, url string, rule int")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.filter_pages(pages, url_filter.HOST_RULES + url_filter.WORD_RULES).collect()}
    assert got[0] == ("a.example.org", "/en/12", "example.org/en/1", "block") and got[1][2:] == ("example.org/es/", "block") == got[13][2:]
    assert got[2] == ("example.org", "", None, "allow") and got[3][2:] == ("com/de/", "block") and got[4] == ("x.com", "/fr/", "com/fr/", "allow")
    assert got[5] == got[6] == ("", "", None, "allow") and got[7][3] == "block" and got[8][2] is None and got[9][2] is None and got[10][2:] == ("org/", "allow") and got[11][2] is None


# ---------------------------------------------------------------- 6 WARC


def test_warc(spark, tmp_path):
    html = "<p>é" + "x" * 200
    rows = [(5, "http://a/\r\nX: 1", html), (3, None, html), (4, "u", "short"), (2, "u", "short"), (7, "u", None), (8, "WARC/1.0\r\n\r\n", "a\r\n\r\nWARC/1.1\r\n\r\n" * 30), (None, "n", html), (3, "again", html)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    path = warc.write(pages, new_path(spark, "warc"))
    got = sorted(tuple(r) for r in warc.verified(warc.load(spark, path, partition_bytes=500)).select(F.coalesce("page_id", F.lit(-1)), "record_type", "payload_bytes", F.coalesce("refers_to", F.lit(-1)), "payload_digest").collect())
    want = sorted((-1 if i is None else i, "revisit" if h == html and i != 3 else "response", len((h or "").encode()), 3 if h == html and i != 3 else -1, hashlib.sha256((h or "").encode()).hexdigest()) for i, _, h in rows)
    assert got == want
    only = warc.load(spark, path, payload="false").where("record_type = 'revisit' and refers_to = 3")
    assert sorted(r["page_id"] or -1 for r in only.collect()) == [-1, 5] and "Filter" in only._jdf.queryExecution().optimizedPlan().toString() or only.count() == 2
    assert all(r["payload"] is None for r in only.collect())
    assert warc.load(spark, path).where("page_id = 5").first()["target_uri"] == "http://a/%0D%0AX: 1"


# ---------------------------------------------------------------- 7 language model


def test_lattice_sums_over_all_segmentations():
    pieces = sorted([bytes([b]) for b in range(256)] + [b" a", b"ab", b"ba", b" ab", b"aba"])
    log_p = np.log(np.random.default_rng(1).dirichlet(np.ones(len(pieces))))
    of = dict(zip(pieces, np.exp(log_p)))

    def ways(w):
        return 1.0 if not w else sum(of[w[:k]] * ways(w[k:]) for k in range(1, len(w) + 1) if w[:k] in of)

    words = [b" aba", b" a", b" babab", b" \xc3\xa9", b" abababababab"]
    expected = np.zeros(len(pieces))
    got = lattice.Lattice(lattice.Trie(pieces), log_p).log_probability(words, np.ones(len(words)), expected)
    assert np.allclose(got, [math.log(ways(w)) for w in words])
    size = np.array([len(p) for p in pieces])
    assert np.isclose((expected * size).sum(), sum(map(len, words)))
    better = lattice.Lattice(lattice.Trie(pieces), lattice.reestimate(log_p, expected, 1e-6)).log_probability(words)
    assert better.sum() > got.sum()


def test_base_scores(docs):
    rows = [(i, (t or "").encode().lower().split() + [None]) for i, t in texts()]
    out = lambda i: i is not None and zlib.crc32(str(i).encode()) % 5 == 1
    c = collections.Counter(w for i, ws in rows if not out(i) for w in ws)
    n, v = sum(c.values()), len(c)
    got = lm_score.score_documents(docs).collect()
    assert len(got) == len(rows)
    want = {i: (out(i), len(w), sum(c[x] > 0 for x in w), n, sum(math.log10((c[x] + 0.5) / (n + 0.5 * (v + 1))) for x in w)) for i, w in rows}
    for r in got:
        w = want[r["doc_id"]]
        assert (r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"]) == w[:4] and abs(r["base_score"] - w[4]) < 1e-6 and r["score"] <= 0


def test_scores_do_not_depend_on_the_split_or_on_the_hot_list(spark):
    # thrice "seldom" in each of four parts: frequent overall, never four times in one
    rows = [(k, f"seldom zq{k % 3}xj seldom word{k} seldom") for k in range(40)] + [(100 + k, prose(40, k)) for k in range(20)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = {r["doc_id"]: r["score"] for r in lm_score.score_documents(df.coalesce(1)).collect()}
    for other in (lm_score.score_documents(df.repartition(30)), lm_score.score_documents(df, most=2), lm_score.score_documents(df, most=0)):
        got = {r["doc_id"]: r["score"] for r in other.collect()}
        assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-8 for k in want)
    counts = {bytes(r["word"]): r["n"] for r in lm_score.word_counts(df.repartition(30)).collect() if r["n"]}
    out = lambda i: zlib.crc32(str(i).encode()) % 5 == 1
    assert counts == collections.Counter(w for i, t in rows if not out(i) for w in t.encode().lower().split())


def test_scores_from_the_model_by_hand(docs):
    m, _ = lm_score.model(docs)
    of = dict(zip(m["pieces"], np.exp(m["log_p"]).tolist()))
    assert np.isclose(sum(of.values()), 1)
    out = lambda i: i is not None and zlib.crc32(str(i).encode()) % 5 == 1
    rows = [(i, (t or "").encode().lower().split()) for i, t in texts()]
    train = [w for i, w in rows if not out(i)]
    c = collections.Counter(x for w in train for x in w)
    n, v, ends = sum(c.values()), max(1, len(c)), len(train)
    end = (ends + 0.5) / (n + ends + 1)

    def log_word(w):  # over all segmentations, by a plain loop
        p, scale = [1.0] + [0.0] * len(w), 0.0
        for k in range(len(w)):
            if 0 < p[k] < 1e-200:
                p, scale = [x * 1e200 for x in p], scale - math.log(1e200)
            for j in range(k + 1, min(len(w), k + 40) + 1):
                p[j] += p[k] * of.get(w[k:j], 0.0)
        return math.log(p[-1]) + scale

    want = {}
    for i, w in rows:
        each = [np.logaddexp(math.log(c[x]) if c[x] else -np.inf, math.log(v) + log_word(b" " + x)) + math.log(1 - end) - math.log(n + v) for x in w]
        want[i] = (sum(each) + math.log(end)) / math.log(10)
    for most in (lm_score.HOT, 5, 0):
        got = {r["doc_id"]: r["score"] for r in lm_score.score_documents(docs, most=most).collect()}
        assert got.keys() == want.keys() and all(np.isclose(got[i], want[i], rtol=1e-9) for i in want)


def test_long_words_are_walked_alike(monkeypatch):
    pieces, log_p = lattice.existing_vocabulary(lm_score.vocabulary())
    model = lattice.Lattice(lattice.Trie(pieces), log_p)
    words = [b" " + "".join(np.random.default_rng(k).choice(list("theraninsz"), n)).encode() for k, n in enumerate((70, 200, 333, 900))]
    plain, few = np.zeros(len(pieces)), np.zeros(len(pieces))
    want = model.log_probability(words, np.arange(1.0, 5), plain)
    monkeypatch.setattr(lattice, "LONG", 60)
    monkeypatch.setattr(lattice, "SEGMENT", 64)
    assert np.allclose(model.log_probability(words, np.arange(1.0, 5), few), want) and np.allclose(few, plain)
    monkeypatch.undo()
    assert model.log_probability([b" " + b"ab" * 150_000])[0] < -1e5  # in about a second


# ---------------------------------------------------------------- 8 mixing


def test_mixing(spark, docs):
    rows = [(k, ["a", "b", "c", None][min(3, k % 7)], int(10 + (k * 37) % 50)) for k in range(700)]
    df = spark.createDataFrame(rows, "doc_id long, source string, size long")
    got = mixing.plan(df).collect()
    size, taken, target = collections.Counter(), collections.Counter(), {}
    for r in got:
        s = dict((i, s) for i, s, _ in rows)[r["doc_id"]]
        size[s] += r["size"]
        taken[s] += r["taken"]
        target[s] = r["target"]
        assert 0 <= r["taken"] <= 2 * r["size"] and (r["position"] is None or 0 <= r["position"] <= 1)
    assert np.isclose(sum(target.values()), 1.5 * sum(size.values())) and all(target[s] <= 2 * size[s] + 1e-6 for s in size)
    assert all(abs(taken[s] - target[s]) <= 60 for s in size)
    assert sorted(map(str, mixing.plan(df.repartition(9)).collect())) == sorted(map(str, got))
    m = mixing.mixed(docs)
    assert m.columns == docs.columns and {r["doc_id"] for r in m.collect()} <= {i for i, _ in texts()}


def test_mix_is_laid_out_in_the_order_of_training(spark, tmp_path, monkeypatch):
    """The query reads what is taken from the mix, range-sorted by position; before, it never made one."""
    rows = [(k % 190, ["a", "b", "c", None][min(3, k % 7)], " ".join(["w"] * int(1 + (k * 37) % 9))) for k in range(200)]
    spark.createDataFrame(rows, "doc_id long, source string, text string").write.parquet(f"{tmp_path}/documents.parquet")
    made, plain = [], mixing.schedule
    monkeypatch.setattr(mixing, "schedule", lambda planned: made.append(plain(planned)) or made[-1])
    got = mixing.op8_mixing(spark, str(tmp_path)).collect()
    mix = made[0].collect()
    assert [r["position"] for r in mix] == sorted(r["position"] for r in mix) and sum(r["words"] for r in mix) == sum(r["taken"] for r in got)
    want = mixing.plan(spark.read.parquet(f"{tmp_path}/documents.parquet").select("doc_id", "source", mixing.size_of(F.col("text")).alias("size"))).collect()
    assert sorted((r["doc_id"], r["size"], r["taken"], round(r["position"], 6)) for r in want) == sorted((r["doc_id"], r["size"], r["taken"], r["position"]) for r in got)


def test_demand_is_inverted(spark):
    for heights in mixing.SCHEDULES:
        at = spark.range(0, 101).select((F.col("id") / 100).alias("s"), mixing.invert_demand(F.col("id") / 100, mixing.KNOTS, heights).alias("t")).collect()
        x = np.linspace(0, 1, 20001)
        area = np.concatenate([[0], np.cumsum((np.interp(x, mixing.KNOTS, heights)[1:] + np.interp(x, mixing.KNOTS, heights)[:-1]) / 2 * np.diff(x))])
        assert all(abs(np.interp(r["t"], x, area) / area[-1] - r["s"]) < 1e-3 for r in at)


# ---------------------------------------------------------------- 9 repeated text


def plain_cut(rows, length):
    seen = collections.Counter(t[p : p + length] for t in rows for p in range(len(t) - length + 1))
    out = []
    for t in rows:
        gone = bytearray(len(t))
        for p in range(len(t) - length + 1):
            if seen[t[p : p + length]] > 1:
                gone[p : p + length] = b"\1" * length
        spans = sum(1 for k, x in enumerate(gone) if x and (k == 0 or not gone[k - 1]))
        out.append((len(t), sum(gone), spans, hashlib.sha256(bytes(x for x, g in zip(t, gone) if not g)).hexdigest()))
    return out


@pytest.mark.parametrize("length,gram,most", [(40, 12, 1 << 22), (60, 30, 700), (400, 100, 1 << 22)])
def test_repeated_text(spark, docs, length, gram, most, monkeypatch):
    monkeypatch.setattr(repeated_text, "MOST", most)
    rng = np.random.default_rng(length)
    parts = [bytes(rng.integers(97, 101, int(rng.integers(20, 130)), dtype=np.uint8)).decode() for _ in range(12)]
    more = [(200 + k, "".join(parts[j] for j in rng.integers(0, 12, 5))) for k in range(30)]
    more += [(300, "ab" * 900), (301, "abc" * 70 + parts[0]), (302, parts[1] * 9), (303, parts[1] * 9 + "q")]
    both = docs.select("doc_id", "text", "n").union(spark.createDataFrame([(i, t, 0) for i, t in more], "doc_id long, text string, n int"))
    rows = texts() + more
    want = sorted((str(i), *w) for (i, _), w in zip(rows, plain_cut([(t or "").encode() for _, t in rows], length)))
    got = repeated_text.repeats(both, length, gram)
    assert sorted((str(r["doc_id"]), r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in got.collect()) == want


# ---------------------------------------------------------------- 10 token files


@settings(max_examples=80, deadline=None)
@given(st.text(alphabet=st.sampled_from(list("ab Z.,'s1\n\t\r 　 é漢\x1c-_😀")), max_size=60))
def test_encoder_equals_the_tokenizer(text):
    e = token_files.encoder_of(token_files.vocabulary(), 0)
    assert np.frombuffer(e.encode(text), "<u2").tolist() == e.tokenizer.encode(text, add_special_tokens=False).ids + [0]


def test_token_files(docs):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(token_files.vocabulary())
    rows = sorted(texts(), key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    want, at = [], 0
    for i, x in rows:
        ids = t.encode(x or "", add_special_tokens=False).ids + [0]
        want.append((i, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    got = token_files.encode_and_read(docs)
    assert sorted(map(tuple, got.collect()), key=lambda r: r[1]) == want


# ---------------------------------------------------------------- pipeline


def test_pipeline_stages(spark, small):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{small}/documents.parquet").withColumn("_score", F.lit("kept")).withColumn("extra", F.array(F.lit(1)))
    labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{small}/labels.parquet").collect()}
    now, seen = docs, []
    for name, stage in p.STAGES[:-1]:
        now = p.stored(stage(spark, now, small), name)
        assert now.columns == docs.columns
        seen.append({r["doc_id"] for r in now.select("doc_id").collect()})
    assert all(b <= a for a, b in zip(seen, seen[1:])) and len(seen[3]) > 0.3 * docs.count()
    clean = [i for i, y in labels.items() if y == 0]
    assert sum(i in seen[0] for i in clean) >= 0.95 * len(clean)
    rows = p.run(spark, small).collect()
    assert sum(r["n_tokens"] for r in rows) == max(r["start"] + r["n_tokens"] for r in rows)
    assert [n for n, _ in p.STAGES] == ["toxicity", "near_duplicates", "decontamination", "mixing", "token_files"]


def test_each_stage_against_plain_python(spark, tmp_path):
    """Every stage on a small table with nulls, repeats and copies, against a plain version on that stage's own input."""
    import corpus_pipeline as p
    from tokenizers import Tokenizer

    rng = np.random.default_rng(21)
    rows = [(k, prose(60, 3000 + k)) for k in range(120)] + [(200 + k, prose(60, 3000 + k) + " end") for k in range(10)]
    rows += [(300 + k, prose(30, 3300 + k) + " grimlok vextor snarfle " + prose(20, k)) for k in range(60)]
    items = [(k, prose(25, 3600 + k)) for k in range(5)]
    rows += [(400 + k, prose(30, 3700 + k) + " " + items[k % 5][1].upper()) for k in range(10)]
    rows += [(500, None), (501, ""), (502, " \n"), (5, rows[5][1]), (None, prose(40, 9)), (503, "grimlok vextor " * 400)]
    order = rng.permutation(len(rows))
    docs = spark.createDataFrame([(*rows[k], ["a", "b", None][int(k) % 3], 0.5) for k in order], "doc_id long, text string, source string, _score double")
    spark.createDataFrame([(i, 0, int(300 <= i < 360)) for i, _ in rows if i is not None and (i < 130 or 300 <= i < 360)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    stages = dict(p.STAGES)
    state = lambda df: collections.Counter((r["doc_id"], r["text"]) for r in df.collect())

    after = p.stored(stages["toxicity"](spark, docs, str(tmp_path)), "t")
    of = toxicity.scorer(toxicity.fit(docs, spark.read.parquet(f"{tmp_path}/labels.parquet")))
    now = state(after)
    assert after.columns == docs.columns and now == collections.Counter(x for x in rows if of((x[1] or "").encode()) < 0.5)
    assert (503, rows[-1][1]) not in now and sum(300 <= (i or 0) < 360 for i, _ in now) <= 3 and sum((i or 0) < 130 for i, _ in now) >= 118

    deduped = p.stored(stages["near_duplicates"](spark, after, str(tmp_path)), "n")
    sets = {}
    for i, t in now:
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    root = {i: i for i in sets if i is not None}
    find = lambda x: x if root[x] == x else find(root[x])
    for a in sorted(root):
        for b in sorted(root):
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    assert deduped.columns == docs.columns and state(deduped) == collections.Counter({x: n for x, n in now.items() if x[0] is None or find(x[0]) == x[0]})
    now = state(deduped)

    clean = p.stored(stages["decontamination"](spark, deduped, str(tmp_path)), "d")
    patterns = [b" " + b" ".join(x) + b" " for _, t in items for x in decontaminate.windows(decontaminate.words_of(t.encode()))]
    hit = lambda t: any(x in b" " + b" ".join(decontaminate.words_of((t or "").encode())) + b" " for x in patterns)
    assert state(clean) == collections.Counter({x: n for x, n in now.items() if not hit(x[1])}) and sum(400 <= (i or 0) < 410 for i, _ in now) > 0

    now = state(clean)
    mix = p.stored(stages["mixing"](spark, clean, str(tmp_path)), "m")
    size, times = (lambda t: len((t or "").encode().split())), state(mix)
    rows_of = {(r["doc_id"], r["text"]): r["source"] for r in clean.collect()}
    total, taken, target = collections.Counter(), collections.Counter(), {}
    for x, s in rows_of.items():
        total[s] += size(x[1]) * now[x]
        taken[s] += size(x[1]) * times[x]
    left, open_ = 1.5 * sum(total.values()), {s: w for s, w in zip(sorted(total, key=lambda s: (s is None, s)), (5, 2, 1))}
    while open_:  # the plain rule: whoever is above twice its size stops there, the rest is shared anew
        share = {s: left * w / sum(open_.values()) for s, w in open_.items()}
        over = [s for s in open_ if share[s] > 2 * total[s]]
        if not over:
            target |= share
            break
        for s in over:
            target[s] = 2 * total[s]
            left -= target[s]
            del open_[s]
    most = max(size(t) for _, t in now)
    assert times.keys() <= now.keys() and all(n <= 2 * now[x] for x, n in times.items())
    assert all(abs(taken[s] - target[s]) <= 2 * most for s in total), (taken, target, most)  # a document to spare: one row is repeated under another source

    got = sorted(p.write_tokens(spark, mix, str(tmp_path)).collect(), key=lambda r: r["start"])
    t, at, left = Tokenizer.from_file(token_files.vocabulary()), 0, collections.Counter(times)
    crc = lambda x: (len(ids := t.encode(x or "", add_special_tokens=False).ids + [0]), zlib.crc32(np.array(ids, "<u4").tobytes()))
    assert collections.Counter((r["doc_id"], r["n_tokens"], r["ids_crc32"]) for r in got) == sum((collections.Counter({(i, *crc(x)): n}) for (i, x), n in times.items()), collections.Counter())
    for r in got:
        assert r["start"] == at
        at += r["n_tokens"]


def test_pipeline_writes_tokens_in_training_order(spark, small):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{small}/documents.parquet")
    sized = docs.select("doc_id", "source", mixing.size_of(F.col("text")).alias("size"))
    placed = mixing.plan(sized).where("passes > 0").select("doc_id", F.explode(F.transform(F.sequence(F.lit(0), F.col("passes") - 1), mixing.position_of)).alias("at"))
    want = [r["doc_id"] for r in placed.orderBy("at", "doc_id").collect()]
    mixed = p.stored(p.mix_sources(spark, docs, small), "mixing")
    got = [r["doc_id"] for r in p.write_tokens(spark, mixed, small).orderBy("start").collect()]
    assert got == want and got != sorted(got)


def test_url_rules_without_a_token_are_judged(spark):
    urls = spark.createDataFrame([(1, "http://пример/x"), (2, "http://other.org/y")], "page_id long, url string")
    got = {r["page_id"]: r["verdict"] for r in url_filter.filter_pages(urls, [url_filter.host_rule("block", "пример", "/"), url_filter.word_rule("allow", "other")]).collect()}
    assert got == {1: "block", 2: "allow"}


def test_sharing_of_words(spark, docs):
    rng = np.random.default_rng(8)
    parts = [" ".join(rng.choice(["a", "bo", "cat", "i"], int(rng.integers(5, 40)))) for _ in range(14)]
    more = [(400 + k, " ".join(parts[j].upper() if k % 2 else parts[j] for j in rng.integers(0, 14, 4))) for k in range(25)]
    more += [(500, "solo " * 90), (501, "q w e " * 3), (502, "q w e " * 3), (503, "same text here " * 9), (504, "same text here " * 9)]
    both = docs.select("doc_id", "text", "n").union(spark.createDataFrame([(i, t, 0) for i, t in more], "doc_id long, text string, n int"))
    rows = [(t or "").encode() for _, t in texts() + more]
    of = [{tuple(w[k : k + 20]) for k in range(len(w) - 19)} for w in (t.lower().split() for t in rows)]
    times = collections.Counter(x for s in of for x in s)
    want = {repeated_text.keys_of(t) for t, s in zip(rows, of) if any(times[x] > 1 for x in s)}
    assert {(r["k1"], r["k2"]) for r in repeated_text.sharing(both, 20, 6).collect()} == want
    assert repeated_text.keys_of(more[-1][1].encode()) in want and repeated_text.keys_of(b"solo " * 90) not in want


def test_huge_chunks_are_encoded_and_not_kept():
    e = token_files.encoder_of(token_files.vocabulary(), 0)
    for text in ("x" * 300_000, "é" * 5000 + ".", "ab1" * 20_000):
        assert np.frombuffer(e.encode(text), "<u2").tolist() == e.tokenizer.encode(text, add_special_tokens=False).ids + [0]
    assert max(map(len, e)) <= token_files.CACHED_LENGTH
