"""Every operator against brute force, and on nulls, empty and long texts, ties, repeated rows, empty tables and
extra columns of clashing names."""

import base64
import hashlib
import zlib
from collections import Counter

import duckdb
import numpy as np
import pyarrow.parquet as pq
import pytest
import tiktoken

from seriesmend import _tokenizer_assets
from seriesmend.llm import op04_ngram_join, op05_line_dedup, op06_decontaminate, op07_chat, op08_warc
from seriesmend.llm.components import components
from seriesmend.llm.op01_fingerprints import edits, fingerprints, fold, groups
from seriesmend.llm.op02_bpe import BytePairCodec, MinimalPerfectHash, decode_documents, encode_documents, round_trip
from seriesmend.llm.op03_language import fit, grams_of, predict, words_of
from seriesmend.llm.op04_ngram_join import common_counts, forest, jaccard_components
from seriesmend.llm.op05_line_dedup import CuckooFilter, LineIndex
from seriesmend.llm.op06_decontaminate import clean, contained
from seriesmend.llm.op09_token_files import ShardReader, read_documents, write_shards
from seriesmend.llm.op10_repeats import remove_repeats
from seriesmend.llm.prefix_free import corpus_order, window_order

SF = "/root/testdata/sf0.001"
TIKTOKEN, JSON, PATTERN = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN
LONG = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon " * 400
EDGE = [
    (1, None, 7),
    (2, "", 7),
    (3, LONG, 7),
    (3, LONG, 7),
    (4, "Same line, twice over\nsame LINE, twice over \n\nshort", 7),
    (5, "same line, twice over\nanother", 7),
    (6, LONG + " tail", 7),
    (None, "no id here but the text is long enough to be a line", 7),
    (7, "12345 !!! 67", 7),
    (8, "  \t\n ", 7),
    (9, "ÜBER straße   ﬁn 🎉 中文", 7),
]
SCHEMA = "doc_id long, text string, keys int"


@pytest.fixture(scope="module")
def edge(spark):
    """An extra column has a name that operators use inside."""
    return spark.createDataFrame(EDGE, SCHEMA).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def docs():
    t = pq.read_table(f"{SF}/documents.parquet").sort_by("doc_id")
    return list(zip(t["doc_id"].to_pylist(), (x or "" for x in t["text"].to_pylist())))


@pytest.fixture(scope="module")
def table(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for name in ("documents", "benchmark", "pages", "conversations"):
        con.execute(f"create view {name} as select * from '{SF}/{name}.parquet'")
    return con


def same(ours, theirs):
    columns = sorted(ours.columns)
    assert columns == sorted(theirs.columns) and len(ours) == len(theirs)
    ours, theirs = (x[columns].sort_values(columns).reset_index(drop=True) for x in (ours, theirs))
    for c in columns:
        assert ((ours[c] == theirs[c]) | (ours[c].isna() & theirs[c].isna())).all(), c


def sha(x: bytes) -> str:
    return hashlib.sha256(x).hexdigest()


# fingerprints


def test_fingerprints(spark, table, docs):
    out = {r["doc_id"]: r for r in edits(table).collect()}
    order = docs[::-1]
    for i, (doc, text) in enumerate(order):
        following, half = order[(i + 1) % len(order)][1], len(text) // 2
        new = text[: len(text) - half] + following[:half]
        r = out[doc]
        assert (r["n_chars"], r["edited_sha256"]) == (len(text), sha(new.encode()))
        assert (r["near_edited"], r["near_next"]) == (float(fold(text) == fold(new)), float(fold(text) == fold(following)))
        assert (r["fingerprint"] == r["edited_fingerprint"]) == (fold(text) == fold(new))


def test_fingerprints_edges(spark, edge, empty):
    prints = {}
    for r in fingerprints(edge).collect():
        prints.setdefault(r["doc_id"], set()).add(r["fingerprint"])
    assert prints[1] == prints[2] == prints[8] and len(prints[3]) == 1
    assert fold("ÜBER  straße ﬁn") == fold("über STRASSE\tfin ")
    assert edits(edge).count() == len(EDGE) and edits(empty).count() == 0
    lone = edits(spark.createDataFrame([(1, "abc", 0)], SCHEMA)).first()
    assert lone["edited_sha256"] == sha(b"aba") and lone["near_next"] == 1.0
    assert groups(fingerprints(edge)).where("n_docs > 1").count() == 2


# byte-level BPE


def test_perfect_hash_parts_equal_hashes(monkeypatch):
    plain = MinimalPerfectHash._hash
    monkeypatch.setattr(MinimalPerfectHash, "_hash", lambda self, keys: plain(self, keys) // np.uint64(1 if self.salt else 1 << 62))
    keys = [b"a", b"b", b"c", b"d", b"e", b"f"]
    made = MinimalPerfectHash(keys)
    assert made.salt == 1
    with pytest.raises(ValueError):
        MinimalPerfectHash([b"a", b"a"])


def test_perfect_hash():
    keys = [str(i).encode() for i in range(5000)]
    assert sorted(MinimalPerfectHash(keys).places(keys).tolist()) == list(range(5000))


def test_bpe(spark, table, docs, edge, empty):
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(TIKTOKEN, "rb"))}
    library = tiktoken.Encoding("own", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
    out = {r["doc_id"]: r for r in round_trip(table, TIKTOKEN, PATTERN).collect()}
    for doc, text in docs:
        ids = library.encode_ordinary(text)
        assert (out[doc]["n_tokens"], out[doc]["ids_sha256"], out[doc]["decoded_sha256"]) == (len(ids), sha(np.array(ids, "<u4").tobytes()), sha(text.encode()))
    codec = BytePairCodec(ranks, PATTERN)
    for text in ("a\tb  c", "x\r\ny", " lead", "\nlead\n", "trail ", "a\n b\n\nc", "a \n b", "c d", "a\x1cb", "<|endoftext|>", "ab" * 3000, " " * 999):
        ids, _ = codec.encode([text])
        assert ids.tolist() == library.encode_ordinary(text) and codec.decode(ids.tolist()) == text.encode()
    back = decode_documents(encode_documents(edge, TIKTOKEN, PATTERN), TIKTOKEN, PATTERN)
    assert Counter(bytes(r["bytes"]) for r in back.collect()) == Counter((t or "").encode() for _, t, _ in EDGE)
    assert round_trip(empty, TIKTOKEN, PATTERN).count() == 0


# language


def test_language(spark, table, empty):
    from pyspark.sql import functions as F

    from seriesmend.llm.op03_language import held_out

    model = fit(table.where(~held_out()))
    out = predict(table, model).join(table.select("doc_id", "lang"), "doc_id").where(held_out()).collect()
    assert np.mean([r["lang"] == r["lang_pred"] for r in out]) >= 0.98 and all(0 <= r["score"] <= 1 for r in out)
    # brute force of the scores of one text, from counts of all training texts
    small = spark.createDataFrame([(1, "the cat the dog", "en"), (2, "der hund die katze", "de"), (3, None, "en"), (4, "x", None)], "doc_id long, text string, lang string")
    m = fit(small)
    counts = {"en": Counter(words_of("the cat the dog")), "de": Counter(words_of("der hund die katze"))}
    vocabulary = set(counts["en"]) | set(counts["de"])
    for word in vocabulary:
        for i, lang in enumerate(m.languages):
            n = sum(counts[lang].values()) + 0.5 * len(vocabulary)
            assert m.vector(word)[i] == pytest.approx(np.log((counts[lang][word] + 0.5) / n))
    known = [g for g in grams_of("thx", 3) if g in m.grams]
    assert known and m.vector("thx") == pytest.approx(np.mean([m.grams[g] for g in known], axis=0))
    edge = spark.createDataFrame(EDGE, SCHEMA)
    rows = {r["doc_id"]: r for r in predict(edge, model).collect()}
    assert all(rows[i]["lang_pred"] == "und" and rows[i]["score"] == 0 for i in (1, 2, 7, 8)) and rows[3]["lang_pred"] != "und"
    nothing = predict(edge, fit(small.limit(0)))
    assert nothing.where(F.col("lang_pred") != "und").count() == 0 and predict(empty, model).count() == 0


def brute_language(rows, texts, smoothing=0.5, longest=5, evidence=30):
    """rows: (text, lang) to learn from. The prediction of each text, one word and one language at a time."""
    words = {}
    for text, lang in rows:
        words.setdefault(lang, Counter()).update(words_of(text.lower()))
    grams = {lang: {n: Counter() for n in range(1, longest + 1)} for lang in words}
    for lang, own in words.items():
        for word, k in own.items():
            for n in range(1, longest + 1):
                for i in range(len(word) + 3 - n):
                    grams[lang][n][f"<{word}>"[i : i + n]] += k
    known = set().union(*words.values())
    known_grams = {n: set().union(*(g[n] for g in grams.values())) for n in range(1, longest + 1)}
    languages, out = sorted(words), []

    def log_frequency(counts, text, vocabulary):
        return np.log((counts[text] + smoothing) / (sum(counts.values()) + smoothing * len(vocabulary)))

    def scores(word):
        if word in known:
            return [log_frequency(words[x], word, known) for x in languages]
        for n in range(min(longest, len(word) + 2), 0, -1):
            met = [g for i in range(len(word) + 3 - n) if (g := f"<{word}>"[i : i + n]) in known_grams[n]]
            if met:
                return [np.mean([log_frequency(grams[x][n], g, known_grams[n]) for g in met]) for x in languages]
        return [0.0] * len(languages)

    for text in texts:
        split = words_of((text or "").lower())
        if not split:
            out.append(("und", 0.0))
            continue
        total = np.mean([scores(w) for w in split], axis=0) * min(len(split), evidence)
        odds = np.exp(total - total.max())
        out.append((languages[int(np.argmax(odds))], odds.max() / odds.sum()))
    return out


def test_language_brute_force(spark, table):
    """Prediction and score of whole texts as one word at a time gives them."""
    from pyspark.sql import functions as F

    from seriesmend.llm.op03_language import held_out

    rows = [(r["text"], r["lang"]) for r in table.where(~held_out() & F.expr("text is not null and lang is not null and length(text) < 600")).collect()][:40]
    model = fit(spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "doc_id long, text string, lang string"))
    asked = [r["text"] for r in table.where(held_out() & (F.length("text") < 400)).collect()][:30] + ["", None, "12 34", "zzzz", "Ünïcode ÉTÉ the"]
    got = predict(spark.createDataFrame(list(enumerate(asked)), "doc_id long, text string"), model).orderBy("doc_id").collect()
    for r, (lang, score) in zip(got, brute_language(rows, asked)):
        assert r["lang_pred"] == lang and r["score"] == pytest.approx(score, abs=1e-9)


def test_language_counts_whole(spark):
    """No language crowds out another: neither from the counts kept nor from the sample."""
    letters = "abcdefghijklmnopqrstuvwxyz"
    many = [a + b + c + d for a in letters for b in letters for c in letters for d in "stuv"]  # 70,304 words, each twice
    small = {2: ["uno", "dos"], 3: ["dos", "ñandú"]}
    rows = [(1, " ".join(many + many), "en")] + [(i, " ".join(x), "es") for i, x in small.items()]
    m = fit(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    counts = {"en": Counter(many + many), "es": Counter(w for x in small.values() for w in x)}
    vocabulary = len(set(counts["en"]) | set(counts["es"]))
    for word in ("uno", "dos", "ñandú", "aaas", "zzzv"):
        expected = [np.log((counts[x][word] + 0.5) / (sum(counts[x].values()) + 0.5 * vocabulary)) for x in m.languages]
        assert word in m.words and m.vector(word) == pytest.approx(expected)
    assert "andú>" in m.grams
    uneven = [(i, f"common w{'abcdefghij'[i % 10]}", "en") for i in range(2000)] + [(5000 + i, f"raro{letters[i]}", "es") for i in range(20)]
    m = fit(spark.createDataFrame(uneven, "doc_id long, text string, lang string"), max_docs=20)
    assert all(f"raro{letters[i]}" in m.words for i in range(20))
    assert np.exp(m.vector("common")[0]) == pytest.approx(20.5 / (40 + 0.5 * len(m.words.texts)))  # 20 rows of the large one
    m = fit(spark.createDataFrame([(i, "ab cd", "en") for i in range(50)], "doc_id long, text string, lang string"), max_chars=16)
    assert np.exp(m.vector("ab")[0]) == pytest.approx(4.5 / 9)  # the fourth row reaches the 16 characters


# n-gram join


def shingles(text: str) -> set:
    words = text.encode().lower().split()
    return set() if not words else {tuple(words)} if len(words) < 5 else {tuple(words[i : i + 5]) for i in range(len(words) - 4)}


def brute_components(rows):
    sets = {}
    for doc, text in rows:
        sets.setdefault(doc, shingles(text or ""))
    low = {d: d for d in sets}
    links = [(a, b) for a in sets for b in sets if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])]
    for _ in sets:
        for a, b in links:
            low[a] = low[b] = min(low[a], low[b])
    return {d: (len(sets[d]), low[d]) for d in sets}


def test_ngram_join(spark, table, docs, duck):
    out = jaccard_components(table).select("doc_id", "n_shingles", "component_id").toPandas()
    same(out, duck.execute(op04_ngram_join.SQL).df())
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in out.itertuples()} == brute_components(docs)


def test_ngram_join_near_copies(spark, empty, edge):
    """Chains, a large group of different near copies, a passage in unlike documents."""
    rng = np.random.default_rng(2)
    word = lambda: "w" + str(rng.integers(10**9))
    base, passage, rows = [word() for _ in range(60)], [word() for _ in range(30)], []
    for i in range(60):
        own = list(base)
        own[int(rng.integers(60))] = word()
        rows.append((i, " ".join(own), 0))
    chain = [word() for _ in range(80)]
    for i in range(60, 70):
        chain[(i - 60) * 7] = word()
        rows.append((i, " ".join(chain), 0))
    rows += [(i, " ".join([word() for _ in range(12)] + passage), 0) for i in range(70, 100)]
    rows += [(100, rows[0][1], 0), (101, "one two", 0), (102, "ONE two", 0), (103, "", 0), (104, None, 0)]
    out = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_components(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert out == brute_components([(d, t) for d, t, _ in rows])
    assert jaccard_components(empty).count() == 0
    got = jaccard_components(edge).collect()
    assert len(got) == len(EDGE) and {r["component_id"] for r in got if r["doc_id"] in (3, 6)} == {3}
    assert [r["component_id"] for r in got if r["doc_id"] is None] == [None]


def test_ngram_join_groups_in_groups(spark):
    """Copies of copies at all distances from a base that may be missing itself: many rows are unlike their pivot but
    like each other, pivots have n-grams of their own, and groups meet."""
    rng = np.random.default_rng(11)
    word = lambda: "w" + str(rng.integers(400))
    rows = []

    def copies(base, edits, count):
        for _ in range(count):
            own = list(base)
            for _ in range(int(rng.integers(edits + 1))):
                at, kind = int(rng.integers(len(own))), int(rng.integers(3))
                own[at : at + (kind > 0)] = [] if kind == 1 else [word()]
            rows.append((len(rows), " ".join(own), 0))

    for size in (30, 60, 120):
        base = [word() for _ in range(size)]
        copies(base, size // 20, 40)
        for part in (size // 10, size // 5, size // 3):
            other = list(base)
            other[:part] = [word() for _ in range(part)]
            copies(other, size // 15, 30)
            copies(other + base[: size // 4], 2, 10)
    out = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_components(spark.createDataFrame(rows, SCHEMA)).collect()}
    want = brute_components([(d, t) for d, t, _ in rows])
    assert out == want and len({c for _, c in want.values()}) > 10


def join_rows(spark, run):
    """The most rows that one join of one of run's plans made."""
    store, most = spark._jsparkSession.sharedState().statusStore(), 0
    before = store.executionsCount()
    run()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    found = store.executionsList(before, 1_000_000)
    for k in (found.apply(i).executionId() for i in range(found.size())):
        values, nodes = store.executionMetrics(k), store.planGraph(k).allNodes()
        for node in (nodes.apply(i) for i in range(nodes.size())):
            for metric in (node.metrics().apply(i) for i in range(node.metrics().size())) if "Join" in node.name() else ():
                value = values.get(metric.accumulatorId())
                if metric.name() == "number of output rows" and value.isDefined():
                    most = max(most, int(value.get().replace(",", "")))
    return most


def test_ngram_join_open_rows(spark, monkeypatch):
    """Copies of a base without one of its passages, with changes of their own: unlike the base, and almost like each
    other. No join makes rows with the square of their number; tiles of any size give the same."""

    def rows(count):
        rng = np.random.default_rng(5)
        base = [f"w{i}" for i in range(200)]
        out = [(0, " ".join(base), 0), (1, " ".join(base + ["end"]), 0)]
        for i in range(2, count):
            own = base[60:] if i % 2 else base[:140]
            for at in rng.integers(len(own), size=int(rng.integers(1, 5))):
                own[int(at)] = f"x{rng.integers(60)}"
            out.append((i, " ".join(own), 0))
        return out

    got, made = [], []
    for count in (60, 240):
        table = spark.createDataFrame(rows(count), SCHEMA)
        made.append(join_rows(spark, lambda: got.append({r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_components(table).collect()})))  # noqa: B023
        assert got[-1] == brute_components([(d, t) for d, t, _ in rows(count)])
    assert made[1] <= 8 * made[0], made
    monkeypatch.setattr(op04_ngram_join, "TILE_ROWS", 20)
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_components(spark.createDataFrame(rows(240), SCHEMA)).collect()} == got[1]


def test_tile_product():
    """Full and thin columns, no rows, no keys; a forest joins what all links join."""
    rng = np.random.default_rng(0)
    for n_x, n_y, keys, most in ((5, 7, 30, 10), (200, 100, 5000, 120), (9, 8, 10**6, 3000), (90, 80, 1500, 1400), (0, 4, 10, 3), (3, 2, 5, 0)):
        x, y = ([np.unique(rng.integers(keys, size=int(rng.integers(most + 1)))) for _ in range(n)] for n in (n_x, n_y))
        want = [[len(np.intersect1d(a, b)) for b in y] for a in x]
        assert common_counts(x, y).tolist() == want
    linked = rng.random((60, 50)) < 0.02
    label = lambda cells: [min(reach(cells, i)) for i in range(110)]

    def reach(cells, start):
        seen, queue = {start}, [start]
        while queue:
            i = queue.pop()
            fresh = {a + b - i for a, b in cells if i in (a, b)} - seen
            seen |= fresh
            queue += fresh
        return seen

    at_x, at_y = forest(linked)
    assert linked[at_x, at_y].all() and len(at_x) < 110
    assert label([(a, 60 + b) for a, b in zip(at_x, at_y)]) == label([(a, 60 + b) for a, b in np.argwhere(linked).tolist()])


def test_ngram_join_null_id(spark):
    rows = [(None, LONG, 1), (5, LONG, 1), (7, LONG, 1), (7, "another text of the same id with more than five words", 1)]
    got = sorted(((r["doc_id"], r["component_id"]) for r in jaccard_components(spark.createDataFrame(rows, SCHEMA)).collect()), key=str)
    assert got == [(5, 5), (7, 5), (7, 5), (None, None)]


def test_components(spark):
    links = [(i, i + 1) for i in range(1, 40)] + [(100, i) for i in range(200, 240)] + [(300, 299)]
    out = {r["doc_id"]: r["component_id"] for r in components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert all(out[i] == 1 for i in range(1, 41)) and all(out[i] == 100 for i in range(200, 240)) and out[300] == out[299] == 299 and len(out) == 83


# line dedup


def test_cuckoo_filter():
    r = np.random.default_rng(1)
    high, low = (r.integers(0, 2**63, 20_000).astype(np.uint64) * np.uint64(2) + np.uint64(1) for _ in range(2))
    f = CuckooFilter.of(high[:10_000], low[:10_000])
    assert f.holds(high[:10_000], low[:10_000]).all() and f.holds(high[10_000:], low[10_000:]).mean() < 0.01
    f.delete(high[:5000], low[:5000])
    assert f.holds(high[5000:10_000], low[5000:10_000]).all() and f.holds(high[:5000], low[:5000]).mean() < 0.01


def test_line_dedup(spark, table, duck):
    from pyspark.sql import functions as F

    out = LineIndex.build(table).kept(table).select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))
    same(out.toPandas(), duck.execute(op05_line_dedup.SQL).df())


def test_line_dedup_can_be_undone(spark, table):
    new = spark.createDataFrame([(9001, "a line that only these two hold\nx", 0), (9000, "A line that only these two hold", 0)], SCHEMA)
    before = LineIndex.build(table)
    both = before.insert(new)
    texts = {r["doc_id"]: r["text"] for r in both.kept(new).collect()}
    assert texts == {9000: "A line that only these two hold", 9001: "x"}
    less = both.delete(spark.createDataFrame([(9000,)], "doc_id long"))
    assert {r["doc_id"]: r["n_dropped"] for r in less.kept(new).collect()}[9001] == 0
    again = less.delete(spark.createDataFrame([(9001,)], "doc_id long"))
    counts = lambda x: {(bytes(r["key"]), r["refs"], r["first_doc_id"]) for r in x.counts.collect()}
    assert counts(again) == counts(before)
    kept = lambda x: {(r["doc_id"], r["text"]) for r in x.kept(table).collect()}
    assert kept(again) == kept(before)


def test_line_dedup_edges(spark, edge, empty):
    out = {r["doc_id"]: r for r in LineIndex.build(edge).kept(edge).collect()}
    assert (out[1]["n_lines"], out[1]["n_dropped"], out[1]["text"]) == (1, 0, "")
    assert out[4]["n_dropped"] == 0 and (out[5]["n_dropped"], out[5]["text"]) == (1, "another")
    assert out[3]["n_dropped"] == 0 and out[None]["n_dropped"] == 0
    rows = LineIndex.build(edge).kept_rows(edge)
    assert rows.columns == edge.columns and rows.count() == len(EDGE)
    assert LineIndex.build(empty).kept(empty).count() == 0
    named = edge.selectExpr("doc_id", "text", "keys as __keys", "keys as __id", "keys as __ID_", "keys as first_doc_id")
    assert LineIndex.build(named).kept_rows(named).columns == named.columns


def test_line_dedup_filters_by_shard(spark, table):
    """Beyond the bound of a broadcast the filters still stand before the join, and let the same lines through."""
    from dataclasses import replace

    found = LineIndex.build(table)
    passed = op05_line_dedup._passing_by_shard(found.postings, found.filters, found.bits, each=1)
    repeated = {bytes(r["key"]) for r in found.counts.collect()}
    rows = [(bytes(r["key"]), r["doc_id"]) for r in passed.collect()]
    every = [(bytes(r["key"]), r["doc_id"]) for r in found.postings.collect()]
    assert sorted(x for x in rows if x[0] in repeated) == sorted(x for x in every if x[0] in repeated)
    assert len(rows) < len(every)
    kept = lambda x: {(r["doc_id"], r["text"]) for r in x.kept(table).collect()}
    assert kept(replace(found, most_bytes=-1)) == kept(found)


# decontamination


def test_decontamination(spark, table, duck, edge, empty):
    items = spark.read.parquet(f"{SF}/benchmark.parquet")
    found = contained(table, items)
    same(found.toPandas(), duck.execute(op06_decontaminate.SQL).df())
    same(contained(table, items, most_grams=400).toPandas(), duck.execute(op06_decontaminate.SQL).df())  # in parts
    left = clean(table, items)
    assert left.columns == table.columns and left.count() == table.count() - found.select("doc_id").distinct().count()
    probes = spark.createDataFrame([(1, None), (2, ""), (3, "12345 !!! 67"), (4, "a b c d e f")], "item_id long, text string")
    assert [(r["doc_id"], r["item_id"]) for r in contained(edge, probes).collect()] == [(7, 3)]
    assert contained(empty, probes).count() == 0 and contained(edge, probes.limit(0)).count() == 0 and clean(edge, probes.limit(0)).count() == len(EDGE)


# chat formatting


def test_chat(spark, duck):
    same(op07_chat.op7_chat_format(spark, SF).toPandas(), duck.execute(op07_chat.SQL).df())


def test_chat_edges(spark):
    text = "a<|end|>\\<|user|>\\\\<"
    assert op07_chat.unescape(op07_chat.escape(text)) == text
    rows = [(1, 0, "user", None), (1, 0, "assistant", text), (1, None, None, "x"), (None, 1, "us<er|>", "y"), (1, 0, "assistant", text)]
    turns = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    segments = op07_chat.format_turns(turns)
    out = {r["conv_id"]: r for r in op07_chat.read_back(segments).collect()}
    order = [("", "x"), ("assistant", text), ("assistant", text), ("user", "")]
    assert out[1]["turns_sha256"] == sha("".join(f"{r}\n{t}\n" for r, t in order).encode()) and out[1]["loss_sha256"] == sha((text * 2).encode())
    assert out[None]["turns_sha256"] == sha("us<er|>\ny\n".encode())
    whole = op07_chat.conversations(segments).where("conv_id = 1").first()
    assert op07_chat.parse(whole["formatted"]) == order
    assert [op07_chat.unescape(whole["formatted"][s["start"] : s["end"]]) for s in whole["loss_spans"]] == [text, text]
    assert op07_chat.read_back(op07_chat.format_turns(turns.limit(0))).count() == 0


def test_chat_long_turn():
    """Reading back looks at each character of a turn once."""
    text = "a<b\\|" * 1_000_000
    formatted = f"<|assistant|>{op07_chat.escape(text)}<|end|><|{op07_chat.escape_role('<|x|>')}|><|image:0|><|end|>"
    assert op07_chat.parse(formatted) == [("assistant", text), ("<|x|>", "<|image:0|>")]
    for bad in ("<|user|>a", "<|user|>a<b<|end|>", "user", "<|us<er|>a<|end|>"):
        with pytest.raises(ValueError):
            op07_chat.parse(bad)


def test_chat_parts(spark):
    parts = [("text", "see <", None, None, None, None, None), ("image", None, "s3://i", 100, 50, None, None), ("audio", None, "s3://a", None, None, 2.0, None), ("document", None, "s3://d", None, None, None, 3)]
    turns = spark.createDataFrame([(1, 0, "assistant", parts)], f"conv_id long, turn long, role string, content {op07_chat.PARTS}")
    from pyspark.sql import functions as F

    r = op07_chat.format_turns(turns, parts=F.col("content")).first()
    assert r["segment"] == "<|assistant|>see \\<<|image:0|><|audio:1|><|document:2|><|end|>"
    assert [(a["kind"], a["ref"], a["tokens"]) for a in r["attachments"]] == [("image", "s3://i", 8), ("audio", "s3://a", 25), ("document", "s3://d", 1536)]
    assert all(r["segment"][a["at"] :].startswith(f"<|{a['kind']}") for a in r["attachments"])


# WARC


def test_warc(spark, duck):
    same(op08_warc.op8_warc(spark, SF).toPandas(), duck.execute(op08_warc.SQL).df())


def test_warc_revisits_and_lookup(spark):
    body = "<p>" + "payload " * 40
    rows = [(5, "http://www.Example.com/a?x=1", body), (3, "https://example.com:8080/b", body), (3, "https://example.com:8080/b", body), (9, "http://www.example.com/a?x=1", body), (7, None, None), (8, "short\n", "s"), (6, "short", "s"), (None, "http://n.org", body)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    directory = op08_warc.write_index(op08_warc.write_archives(pages), lines=2)
    out = sorted(((r["page_id"] or 0, r["record_type"], r["refers_to"], r["payload_bytes"], r["payload_digest"]) for r in op08_warc.read_archives(directory).collect()), key=str)
    full = (len(body), sha(body.encode()))
    assert [x for x in out if x[0] in (3, 5, 9)] == [(3, "response", None, *full)] * 2 + [(5, "revisit", 3, *full), (9, "revisit", 3, *full)]
    assert {x[:3] for x in out if x[0] in (0, 6, 7, 8)} == {(0, "response", None), (6, "response", None), (7, "response", None), (8, "response", None)}
    assert [r["page_id"] for r in op08_warc.lookup(directory, "http://www.example.com/a?x=1")] == [5, 9]
    assert op08_warc.lookup(directory, "https://example.com:8080/b")[0]["payload"] == body.encode()
    assert op08_warc.lookup(directory, "http://nowhere.net/") == []
    assert op08_warc.read_archives(op08_warc.write_index(op08_warc.write_archives(pages.limit(0)))).count() == 0


# token files


def test_token_files(spark, table, docs, edge, empty):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(JSON)
    shards = write_shards(table, JSON, PATTERN, 2, length=64, rows=8)
    out = {r["doc_id"]: r for r in read_documents(shards).collect()}
    at, flat = 0, []
    for doc, text in docs:
        ids = library.encode(text, add_special_tokens=False).ids + [2]
        assert (out[doc]["start"], out[doc]["n_tokens"], out[doc]["ids_crc32"]) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
        flat += ids
    first = shards.orderBy("shard").first()
    ids, mask = ShardReader(first["uri"]).sequence(9)
    assert ids.tolist() == flat[9 * 64 : 10 * 64] and mask.all()
    last = ShardReader(first["uri"]).sequence(-(-first["n_tokens"] // 64) - 1)
    assert last[1].sum() == (first["n_tokens"] - 1) % 64 + 1
    rows = read_documents(write_shards(edge, JSON, PATTERN, 2)).collect()
    assert len(rows) == len(EDGE) and min(rows, key=lambda r: r["start"])["doc_id"] is None
    assert {r["n_tokens"] for r in rows if r["doc_id"] in (1, 2)} == {1}
    assert read_documents(write_shards(empty, JSON, PATTERN, 2)).count() == 0


def test_token_files_added_tokens(spark):
    """A text that spells a token added to the vocabulary has its id, as with the library."""
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(JSON)
    texts = ["a <|endoftext|> b", "plain", "<|endoftext|>", "x<|endoftext|><|endoftext|>\n\ny", "<|endoftext|ing", ""]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    out = {r["doc_id"]: (r["n_tokens"], r["ids_crc32"]) for r in read_documents(write_shards(df, JSON, PATTERN, 2)).collect()}
    want = [library.encode(t, add_special_tokens=False).ids + [2] for t in texts]
    assert want[0] == [64, 220, 50256, 275, 2]
    assert out == {i: (len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())) for i, ids in enumerate(want)}


# repeated byte strings


def brute_repeats(rows, length=50):
    first, out = {}, []
    for doc, text in rows:
        b = (text or "").encode()
        for i in range(len(b) - length + 1):
            w = b[i : i + length]
            first[w] = min(first.get(w, doc), doc)
    for doc, text in rows:
        b = (text or "").encode()
        gone = bytearray(len(b))
        for i in range(len(b) - length + 1):
            if first[b[i : i + length]] < doc:
                gone[i : i + length] = b"\1" * length
        out.append((doc, bytes(c for c, g in zip(b, gone) if not g), sum(1 for i in range(len(b)) if gone[i] and (i == 0 or not gone[i - 1]))))
    return out


def test_repeats(spark, table, docs):
    out = [(r["doc_id"], bytes(r["kept"]), len(r["spans"])) for r in remove_repeats(table).collect()]
    assert sorted(out) == brute_repeats(docs)


def test_repeats_edges(spark, edge, empty):
    big = 1 << 62
    rows = [(d if d is not None else big, t) for d, t, _ in EDGE] + [(20, "é" * 60), (21, "x" + "é" * 60), (22, "ab" * 40), (23, "ab" * 50), (24, "a" * 49)]
    df = edge.unionByName(spark.createDataFrame([(d, t, 0) for d, t in rows[len(EDGE) :]], SCHEMA))
    out = [(r["doc_id"] if r["doc_id"] is not None else big, bytes(r["kept"]), len(r["spans"])) for r in remove_repeats(df).collect()]
    assert sorted(out) == sorted(brute_repeats(rows))
    assert remove_repeats(empty).count() == 0


def test_suffix_orders():
    texts = [b"abracadabra" * 9, b"abracadabra" * 7 + b"xyz", b"", b"zz"]
    naive = sorted((t[i:], k, i) for k, t in enumerate(texts) for i in range(len(t)))
    assert corpus_order(texts, 12) == [(k, i) for _, k, i in naive]
    blob = np.frombuffer(b"".join(texts), np.uint8)
    starts = np.arange(len(blob) - 49)
    order, new = window_order(blob, starts)
    pieces = [blob[s : s + 50].tobytes() for s in starts[order]]
    assert pieces == sorted(pieces) and new.tolist() == [True] + [a != b for a, b in zip(pieces, pieces[1:])]


def test_corpus_order_of_repetitive_texts():
    """Long repeats, shared tails and texts of every length around a window: phrases, dictionary and parse give the order."""
    rng = np.random.default_rng(4)
    base = bytes(rng.integers(97, 100, 900).astype(np.uint8))
    texts = [base, base[100:700], base[:400] + b"z" + base[400:], b"ab" * 120, b"ab" * 121, b"", b"a", base[850:], base[:50], base[:49], base[:51], bytes(200), base]
    naive = sorted((t[i:], k, i) for k, t in enumerate(texts) for i in range(len(t)))
    assert corpus_order(texts) == [(k, i) for _, k, i in naive]
    assert corpus_order([]) == [] and corpus_order([b"", b""]) == []
