"""Each operator against brute force, an exact round trip or held-out accuracy, and on awkward tables."""

from __future__ import annotations

import hashlib
import itertools
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from conftest import SF
from pyspark.sql import functions as F

from interplay.llm import anisotropic, hashing, langid, linededup, mtree, order_minhash, packing, quality, sentencepiece, sharding, warc
from interplay.llm.common import tokenizer_file

DOC = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in any column, empty, blank, very long, equal and repeated rows."""
    long = " ".join(f"word{i % 977}" for i in range(30_000))
    rows = [(1, None, "en", "a", 0), (2, "", None, "a", 0), (3, "  \n \n", "en", None, 5), (None, "no id at all", "en", "b", 9), (5, long, "en", "a", len(long)), (6, "same text here", "fr", "b", 14), (7, "same text here", "fr", "b", 14), (8, "same text here", "fr", "b", 14), (8, "same text here", "fr", "b", 14), (9, "12 34 !!", "de", "c", 8), (10, "日本語 テキスト", "en", "c", 8)]
    return spark.createDataFrame(rows, DOC)


def empty(spark):
    return spark.createDataFrame([], DOC)


# ---- 1


def test_warc_round_trip(spark):
    big = "x" * 1500
    rows = [(1, "http://a", big), (2, "http://b", big), (3, None, None), (4, "http://c\r\nX: y", "small"), (5, "u", "small"), (None, "v", big), (2, "http://b", big), (6, "w", "é" * 700)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("payload", F.lit("clash")).withColumn("n", F.lit(1))
    got = warc.archived_pages(pages).collect()
    assert len(got) == len(rows)
    for r in got:
        payload = next(((h or "").encode() for i, _, h in rows if i == r["page_id"]), b"")
        assert (r["payload_bytes"], r["payload_digest"]) == (len(payload), hashlib.sha1(payload).hexdigest())
        if payload != big.encode():
            assert (r["record_type"], r["refers_to"]) == ("response", None)
    shared = [(r["page_id"], r["record_type"], r["refers_to"]) for r in got if r["payload_bytes"] == 1500]
    assert Counter(shared) == {(2, "response", None): 1, (2, "revisit", 2): 1, (1, "revisit", 2): 1, (None, "revisit", 2): 1}
    assert len({r["record_id"] for r in got}) == len(got)
    made = warc.bundles(warc.resolved(pages)).persist()
    two = spark.createDataFrame([(r["record_id"],) for r in warc.read_back(made).where("page_id = 2").collect()], "record_id string")
    assert sorted(r["record_type"] for r in warc.fetch(made, two).collect()) == ["response", "revisit"]
    assert warc.archived_pages(pages.limit(0)).isEmpty()


def test_warc_frames_and_files(spark, tmp_path):
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    made = warc.bundles(warc.resolved(pages), frame_bytes=20_000, bundle_bytes=200_000).persist()
    row = made.first()
    reader = warc.BundleReader(bytes(row["archive"]))
    assert len(reader.spans) > 3
    for x in row["index"][::7]:
        assert warc.parse_record(reader.frame(x["frame"])[x["offset"] : x["offset"] + x["length"]])[0] == x["record_id"]
    ids = [x["record_id"] for x in row["index"][:3]]
    got = warc.fetch(made, spark.createDataFrame([(i,) for i in ids], "record_id string"))
    assert {r["record_id"] for r in got.collect()} == set(ids)
    files = [r["path"] for r in warc.export_files(made, str(tmp_path)).collect()]
    import zstandard

    text = b"".join(zstandard.ZstdDecompressor().stream_reader(open(f, "rb"), read_across_frames=True).read() for f in files)
    assert text.count(b"WARC/1.1\r\n") == pages.count()
    bad = bytearray(row["archive"])
    bad[len(bad) // 3] ^= 1
    with pytest.raises(Exception):
        [warc.BundleReader(bytes(bad)).frame(k) for k in range(len(reader.spans))]


# ---- 2


def test_sentencepiece_equals_the_library(spark, docs, odd):
    import sentencepiece as library

    sp = library.SentencePieceProcessor(model_file=tokenizer_file(sentencepiece.MODEL))
    extra = spark.createDataFrame([(-3, "  a   b\n\n c\r\n"), (-4, "😀"), (-5, "a" * 200 + " " + "zq" * 90), (-6, "<s> <0x0A> tab\there ▁x")], "doc_id long, text string")
    some = docs.select("doc_id", "text").unionByName(odd.where("doc_id <> 8").select("doc_id", "text")).unionByName(extra)
    got = {(r["doc_id"], r["text"]): list(r["ids"]) for r in sentencepiece.encode(some).collect()}
    want = {(r["doc_id"], f" {r['text']}".replace("▁", " ") if r["text"] else ""): sp.encode(r["text"] or "") for r in some.collect()}
    assert got == want
    few = docs.where("doc_id < 30")
    whole = {r["doc_id"]: (r["ids"], r["best"]) for r in sentencepiece.encode(few).collect()}
    assert whole == {r["doc_id"]: (r["ids"], r["best"]) for r in sentencepiece.encode(few, head_words=100).collect()}
    made = sentencepiece.encoded_documents(docs.withColumn("name", F.lit(1)).withColumn("ids", F.lit("clash")))
    assert all(r["round_trip"] and r["best_round_trip"] for r in made.collect())
    assert sentencepiece.encoded_documents(empty(spark)).isEmpty()


def best_sum(word, score, low):
    """Brute force over all ways to cut a word, for the largest sum of scores."""
    best = [0.0]
    for e in range(1, len(word) + 1):
        best.append(max(best[s] + (score[word[s:e]] if word[s:e] in score else low) for s in range(e) if word[s:e] in score or s == e - 1))
    return best[-1]


def test_best_path_of_the_public_model(spark, docs):
    model = sentencepiece.load(tokenizer_file(sentencepiece.MODEL))
    score, low = {p: s for _, p, s in model.pieces}, min(s for _, _, s in model.pieces) - 10
    by_id = {i: s for i, _, s in model.pieces}
    long = spark.createDataFrame([(" " + "zq" * 50,), (" 😀x",)], "word string")
    words = sentencepiece.distinct_words(docs, model).select("word").limit(3000).unionByName(long)
    rows = sentencepiece.encode_words(words, model).collect()
    for r in rows:
        got = 0.0
        left = list(r["best"])
        while left:
            x = left.pop(0)
            if x in by_id:
                got += by_id[x]
            else:  # the bytes of a character
                first = model.bytes_.index(x)
                left = left[(1 if first >= 0xC0 else 0) + (first >= 0xE0) + (first >= 0xF0) :]
                got += low
        assert abs(got - best_sum(r["word"], score, low)) < 1e-6
    assert sum(list(r["ids"]) != list(r["best"]) for r in rows) > 100


def test_merges_out_of_turn(spark):
    """One pass over the merges in their turns is BPE, but for words with late pieces, which are found: here cba, whose turn is before that of ba."""
    pieces = [(0, "a", -9.0), (1, "b", -9.0), (2, "c", -9.0), (3, "cba", -1.0), (4, "ab", -2.0), (5, "ba", -3.0), (6, "aba", -4.0), (7, "abab", -5.0), (8, "bc", -6.0)]
    model = sentencepiece.Model("bpe", tuple(pieces), (), 4, tuple(p.encode() for _, p, _ in pieces), 99)
    assert sentencepiece.late_pieces(model) == [3]
    assert len(sentencepiece.late_pieces(sentencepiece.load(tokenizer_file(sentencepiece.MODEL)))) == 1
    score, ids = {p: s for _, p, s in pieces}, {p: i for i, p, _ in pieces}

    def merged(word):
        parts = list(word)
        while able := [(-score[q], k) for k in range(len(parts) - 1) if (q := parts[k] + parts[k + 1]) in score]:
            k = min(able)[1]
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
        return [ids.get(p, 99) for p in parts]

    words = ["".join(w) for n in (1, 2, 3, 5) for w in itertools.product("abcz", repeat=n)] + ["abcba" * 12, "cbaab" * 13]
    rows = sentencepiece.encode_words(spark.createDataFrame([(w,) for w in words], "word string"), model).collect()
    assert {r["word"]: list(r["ids"]) for r in rows} == {w: merged(w) for w in words}


def test_viterbi_is_the_best_path(spark):
    pieces = [(0, "a", -2.0), (1, "b", -2.5), (2, "ab", -3.0), (3, "ba", -3.7), (4, "aab", -5.1), (5, "bb", -4.0), (6, "abab", -6.0)]
    model = sentencepiece.Model("unigram", tuple(pieces), (), 4, tuple(p.encode() for _, p, _ in pieces), 99)
    words = ["".join(w) for n in (1, 3, 5) for w in itertools.product("abz", repeat=n)]
    df = spark.createDataFrame([(w,) for w in words], "word string")
    score = {p: (s, i) for i, p, s in pieces}

    def paths(w):
        if not w:
            yield 0.0, []
        for k in range(1, min(4, len(w)) + 1):
            if w[:k] in score or k == 1:
                s, i = score.get(w[:k], (-16.0, 99))
                for t, rest in paths(w[k:]):
                    yield s + t, [i, *rest]

    def total(ids):
        return sum({i: s for i, _, s in pieces}.get(i, -16.0) for i in ids)

    for r in sentencepiece.encode_words(df, model).collect():
        best = max(t for t, _ in paths(r["word"]))
        assert abs(total(r["ids"]) - best) < 1e-9 and abs(total(sentencepiece.fold_long(r["word"], [{"s": s, "e": e, "id": score[r["word"][s:e]][1], "score": score[r["word"][s:e]][0]} for s in range(len(r["word"])) for e in range(s + 1, len(r["word"]) + 1) if r["word"][s:e] in score], model)) - best) < 1e-9


# ---- 3 and 6


def vectors_of(spark, n=700, seed=1):
    rng = np.random.default_rng(seed)
    x = rng.normal(size=(n, 8)).round(3).astype(np.float32)
    x[50:90] = x[50]
    rows = [(int(i * 10), v.tolist()) for i, v in enumerate(x)]
    rows += [(7, None), (-100, [None] * 8), (-200, [float("nan")] * 8), (-300, [float("inf")] + [0.0] * 7), (-400, [0.0] * 8), (-500, [1.0, 2.0]), (1000, rows[100][1])]
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("block", F.lit("clash"))


def test_neighbours(spark):
    df = vectors_of(spark)
    ok = [(r["vec_id"], np.array(r["embedding"], float)) for r in df.collect() if r["embedding"] and len(r["embedding"]) == 8 and None not in r["embedding"] and np.isfinite(r["embedding"]).all() and np.any(r["embedding"])]
    got = defaultdict(list)
    for r in anisotropic.search(df).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    hit = n = 0
    for i, (q, v) in enumerate(ok):
        if q % 100 or q == 1000:
            continue
        want = sorted((float(np.sqrt(((v - w) ** 2).sum())), k) for j, (k, w) in enumerate(ok) if j != i)[:10]
        hit += len({k for k, _ in got[q]} & {k for _, k in want})
        n += 10
        assert all(abs(s - float(np.sqrt(((v - dict(ok)[k]) ** 2).sum()))) < 1e-12 for k, s in got[q] if k != 1000)
        assert got[q] == sorted(got[q], key=lambda x: (x[1], x[0]))
    assert hit / n >= 0.95
    assert anisotropic.search(df.limit(0)).isEmpty()


@pytest.mark.parametrize("kind", ["clusters", "norms", "offset"])
def test_neighbours_are_exact_where_codes_say_little(spark, kind):
    rng = np.random.default_rng(5)
    x = rng.normal(size=(1500, 12))
    if kind == "clusters":  # of more rows than are reranked, all of one code
        x = rng.normal(size=(3, 12))[rng.integers(0, 3, 1500)] + 1e-5 * x
    elif kind == "norms":
        x *= 10.0 ** rng.uniform(-6, 6, (1500, 1))
    else:
        x = 1e6 + 1e-3 * x
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = defaultdict(list)
    for r in anisotropic.search(df, block_rows=700).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["score"], r["vec_id"]))
    assert set(got) == set(range(0, 1500, 100))
    for q, found in got.items():
        assert found == sorted((float(np.sqrt(((x[q] - v) ** 2).sum())), i) for i, v in enumerate(x) if i != q)[:10]


def test_codes_prefer_small_parallel_error():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(1500, 16))
    plain, aware = anisotropic.Codec(16, threshold=0.0).fit(x), anisotropic.Codec(16, threshold=0.6).fit(x)

    def parallel(c):
        codes = c.encode(x)
        y = np.hstack([c.centers[s][codes[:, s]] for s in range(len(c.cuts))])
        return ((((x - y) * x).sum(1) / np.linalg.norm(x, axis=1)) ** 2).mean()

    assert aware.eta > plain.eta and parallel(aware) < parallel(plain)


def test_top_products(spark):
    df = vectors_of(spark, 900)
    ok = [(r["vec_id"], np.floor(1024 * np.array(r["embedding"], float)).astype(int)) for r in df.collect() if r["embedding"] and len(r["embedding"]) == 8 and None not in r["embedding"] and np.isfinite(r["embedding"]).all()]
    got = defaultdict(list)
    for r in mtree.search(df).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    for i, (q, v) in enumerate(ok):
        if q % 100 == 0 and q != 1000:
            want = sorted(((-int(v @ w), k) for j, (k, w) in enumerate(ok) if j != i))[:10]
            assert got[q] == [(k, -s) for s, k in want]
    parts = {(r["query_id"], r["rank"]): (r["vec_id"], r["score"]) for r in mtree.search(df, cells=40, cell_rows=16, block_rows=8).where("query_id <> 1000").collect()}
    assert {(q, k + 1): x for q, hits in got.items() if q != 1000 for k, x in enumerate(hits)} == parts  # whatever the cells and blocks
    assert mtree.search(df.limit(0)).isEmpty()
    with pytest.raises(ValueError):
        mtree.search(spark.createDataFrame([(100, [1e30, 1.0]), (101, [1.0, 2.0])], "vec_id long, embedding array<double>"))


def test_near_clusters_save_distances(spark):
    rng = np.random.default_rng(4)
    centers = rng.normal(size=(60, 6)) * 50
    x = centers[rng.integers(0, 60, 6000)] + rng.normal(size=(6000, 6))
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = mtree.search(df, cells=64, cell_rows=64).select("query_id", "computed").distinct().collect()
    assert len(got) == 60 and sum(r["computed"] for r in got) < 0.25 * 60 * 6000


def test_tree_skips_distances():
    rng = np.random.default_rng(2)
    centers = rng.normal(size=(40, 6)) * 4000
    x = (centers[rng.integers(0, 40, 4000)] + rng.normal(size=(4000, 6)) * 60).astype(int)
    pages = mtree.build(mtree.lifted(x))
    names = np.arange(len(x))
    pts = mtree.lifted(x)
    tree = mtree.Tree(pa.table({"page": list(range(len(pages))), "leaf": [p[0] for p in pages], "ids": [names[p[1]].tolist() for p in pages], "firsts": [names[p[1]].tolist() for p in pages], "coords": [pts[p[1]].ravel().tolist() for p in pages], "radius": [p[2].tolist() for p in pages], "to_parent": [p[3].tolist() for p in pages], "child": [p[4].tolist() for p in pages]}))
    for q in range(0, 4000, 500):
        got, computed = tree.nearest(x[q], 11)
        s = x @ x[q]
        s[q] = -(2**60)
        assert [k for _, _, k in got if k != q][:10] == np.lexsort((names, -s))[:10].tolist() and computed < 2500


# ---- 4


def test_tokens_equal_the_tokenizers_library(spark, docs, odd):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokenizer_file("byte_bpe_50k.json"))
    both = docs.select("doc_id", "text").unionByName(odd.where("doc_id <> 8").select((F.col("doc_id") + 10**6).alias("doc_id"), "text")).unionByName(spark.createDataFrame([(-1, "a b\t\t\nc  d　e 's 12٣٤"), (-2, "<|endoftext|> x"), (-3, "a <|endoftext|> b"), (-4, "a<|endoftext|><|endoftext|>b <|endoftext| c"), (-5, "  <|endoftext|>\n ")], "doc_id long, text string"))
    got = defaultdict(dict)
    for r in packing.pieces(both).collect():
        got[r["doc_id"]][r["piece"]] = r
    for r in both.collect():
        ids = [*t.encode(r["text"] or "", add_special_tokens=False).ids, 2]
        ps = [got[r["doc_id"]][k] for k in range(len(got[r["doc_id"]]))]
        assert sum((list(p["ids"]) for p in ps), []) == ids
        assert all(p["ids_crc32"] == zlib.crc32(np.array(p["ids"], "<u4").tobytes()) and p["length"] == len(p["ids"]) for p in ps)
        assert [p["length"] for p in ps[1:]] == [1024] * (len(ps) - 1) and [p["start"] for p in ps] == list(np.cumsum([0] + [p["length"] for p in ps])[:-1])


def test_packing_is_gapless(spark, docs, odd):
    for df in (docs, odd, empty(spark)):
        rows = packing.packed_documents(df).collect()
        bins = defaultdict(list)
        for r in rows:
            bins[r["sequence_id"]].append((r["offset"], r["length"]))
        for b in bins.values():
            at = 0
            for o, n in sorted(b):
                assert o == at
                at += n
            assert at <= 1024
        least = math.ceil(sum(r["length"] for r in rows) / 1024)
        assert least <= len(bins) <= least * 1.02 + 2


def fullest(items, cap):
    """Brute force: the largest sum of a sub-multiset that holds the largest item."""
    best, top = 0, max(items)
    rest = list(items)
    rest.remove(top)
    for k in range(len(rest) + 1):
        for s in itertools.combinations(rest, k):
            if top + sum(s) <= cap:
                best = max(best, top + sum(s))
    return best


def test_each_bin_has_the_least_slack():
    rng = random.Random(4)
    for _ in range(30):
        items = [rng.randint(1, 30) for _ in range(9)]
        left = Counter(items)
        for times, pattern in packing.plan(dict(left), 40):
            for _ in range(times):
                assert sum(k * v for k, v in pattern.items()) == fullest(list(left.elements()), 40)
                left -= Counter(pattern)
        assert not left
    with pytest.raises(ValueError):
        packing.plan({50: 1}, 40)


# ---- 5


def test_quality_on_held_out_labels(spark, docs):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    learn, test = labels.where("doc_id % 3 <> 0"), labels.where("doc_id % 3 = 0")
    got = quality.classify(docs, learn).select("doc_id", "keep").join(test, "doc_id").collect()
    assert sum(r["keep"] == (r["quality"] == 1) for r in got) / len(got) > 0.93
    kept = quality.kept(docs.withColumn("keep", F.lit(1)).withColumn("host", F.lit("clash")), labels)
    assert kept.columns == [*docs.columns, "keep", "host"] and 0.7 < kept.count() / docs.count() < 1


def posteriors_by_hand(rows):
    """Prior and, for each row (host, path, p, evidence), its site's means without it: the method in plain loops."""
    n, m = len(rows), sum(r[2] for r in rows) / len(rows)
    hosts, paths = defaultdict(list), defaultdict(list)
    for h, x, p, _ in rows:
        hosts[h].append(p)
        paths[h, x].append(p)

    def strength(between, freedom, spread):
        var = (between - freedom * m * (1 - m)) / spread if spread > 0 else 0.0
        return min(max(m * (1 - m) / var - 1, 1.0), 1e6) if var > 0 else 1e6

    mean = lambda x: sum(x) / len(x)
    a = strength(sum(len(x) * (mean(x) - m) ** 2 for x in hosts.values()), len(hosts) - 1, n - sum(len(x) ** 2 for x in hosts.values()) / n)
    b = strength(sum(len(x) * (mean(x) - mean(hosts[k[0]])) ** 2 for k, x in paths.items()), len(paths) - len(hosts), n - sum(len(x) ** 2 / len(hosts[k[0]]) for k, x in paths.items()))
    out = []
    for h, x, p, e in rows:
        host = (sum(hosts[h]) - p + a * m) / (len(hosts[h]) - 1 + a)
        path = (sum(paths[h, x]) - p + b * host) / (len(paths[h, x]) - 1 + b)
        out.append((host, path, 1 / (1 + math.exp(-e) * (1 - path) / path)))
    return m, a, b, out


def test_posteriors_by_hand(spark):
    rng = random.Random(8)
    rows = []
    for h in range(12):
        for x in range(rng.randint(1, 5)):
            level = min(max(0.2 + 0.05 * h + rng.gauss(0, 0.15), 0.02), 0.98)
            for _ in range(rng.choice([1, 2, 40])):
                p = min(max(rng.gauss(level, 0.1), 0.01), 0.99)
                rows.append((f"h{h}", f"x{x}", p, rng.gauss(0, 1)))
    df = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "i int, host string, path string, p double, text_evidence double")
    sites, prior = quality.site_posteriors(df)
    m, a, b, want = posteriors_by_hand(rows)
    assert np.allclose((prior.mean, prior.host, prior.path), (m, a, b))
    got = quality.judged(df, sites, prior, len(rows), 0.5).orderBy("i").collect()
    assert np.allclose([(r["host_mean"], r["path_mean"], r["quality"]) for r in got], want) and all(r["keep"] == (r["quality"] >= 0.5) for r in got)


def test_sparse_sites_shrink(spark):
    rows = [("big", "x", 1.0)] * 400 + [("big", "y", 0.0)] * 400 + [("other", "x", 0.9)] * 300 + [("tiny", "x", 0.0)]
    df = spark.createDataFrame(rows, "host string, path string, p double").withColumn("text_evidence", F.lit(0.0))
    sites, prior = quality.site_posteriors(df)
    got = {(r["host"], r["path"]): r for r in quality.judged(df, sites, prior, len(rows), 0.5).collect()}
    assert abs(prior.mean - (400 + 270) / 1101) < 1e-9
    assert got["big", "x"]["path_mean"] > 0.9 > 0.1 > got["big", "y"]["path_mean"]
    assert abs(got["tiny", "x"]["path_mean"] - prior.mean) < 1e-9 and abs(got["big", "x"]["host_mean"] - 0.5) < 0.05  # nothing but itself tells against it


def test_words_tell_quality(spark):
    """Texts of one shape that differ by their words only."""
    rng = random.Random(2)
    good, bad = ([f"{c}{i:03d}" for i in range(300)] for c in "gb")
    rows = [(i, " ".join(rng.choice(good if i % 2 else bad) for _ in range(40)), "en", "s", 0) for i in range(600)]
    docs = spark.createDataFrame(rows, DOC)
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(400)], "doc_id long, quality int, toxic int")
    got = {r["doc_id"]: r["keep"] for r in quality.classify(docs, labels).collect()}
    assert sum(got[i] == bool(i % 2) for i in range(400, 600)) > 190


def test_quality_on_odd_rows(spark, odd):
    labels = spark.createDataFrame([(5, 1, 0), (9, 0, 0), (77, 1, 1), (6, None, None)], "doc_id long, quality int, toxic int")
    assert quality.classify(odd, labels).count() == odd.count() and quality.kept(odd, labels.limit(0)).count() == odd.count()
    assert quality.kept(empty(spark), labels).isEmpty()


# ---- 7


def test_forward_backward():
    rng = np.random.default_rng(0)
    s, m, starts = rng.normal(size=(9, 3)), rng.normal(size=(3, 3)), np.array([0, 4, 4, 9])
    got, moves = langid.posteriors(s, starts, m, block=2, pairs=True)
    want, expected = np.zeros((9, 3)), np.zeros((3, 3))
    for a, b in zip(starts[:-1], starts[1:]):
        total = 0.0
        post, ex = np.zeros((b - a, 3)), np.zeros((3, 3))
        for path in itertools.product(range(3), repeat=b - a + 1):
            w = np.exp(sum(m[path[i], path[i + 1]] + s[a + i, path[i + 1]] for i in range(b - a)))
            total += w
            for i in range(b - a):
                post[i, path[i + 1]] += w
            for i in range(1, b - a):
                ex[path[i], path[i + 1]] += w
        if b > a:
            want[a:b], expected = post / total, expected + ex / total
    assert np.abs(got - want).max() < 1e-12 and np.abs(moves - expected).max() < 1e-12


def test_languages(spark, docs, odd):
    got = langid.label_documents(docs).join(docs.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in got if r["held_out"]]
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in got)
    assert sum(r["lang_pred"] == r["lang"] for r in held) / len(held) > 0.95
    field = langid.learn(docs)
    out = {r["doc_id"]: r for r in langid.predicted(odd, field).collect()}
    assert [out[i]["lang_pred"] for i in (1, 2, 3, 9)] == ["und"] * 4 and out[5]["lang_pred"] != "und" and len(out) == 10
    fr, en = (docs.where(F.col("lang") == x).orderBy(F.desc("n_chars")).first()["text"][:1500] for x in ("fr", "en"))
    mixed = spark.createDataFrame([(1, f"{fr} {en}")], "doc_id long, text string")
    words = langid.word_labels(mixed, field).orderBy("word").collect()
    half = len(words) // 2
    assert Counter(w["lang"] for w in words[: half - 20]).most_common(1)[0][0] == "fr" and Counter(w["lang"] for w in words[half + 20 :]).most_common(1)[0][0] == "en"
    assert langid.label_documents(empty(spark)).isEmpty()
    assert {r["lang_pred"] for r in langid.label_documents(odd.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


# ---- 8


def cleaned(rows, least):
    """Brute force of the deletion rule over (key, text) in order."""
    seqs = [(t or "").split("\n") if t is not None else [] for _, t in rows]
    at = defaultdict(list)
    for d, ls in enumerate(seqs):
        for p, x in enumerate(ls):
            at[x].append((d, p))
    out = []
    for d, ls in enumerate(seqs):
        reach, kept = -1, []
        for p in range(len(ls)):
            best = 0
            for e, q in at[ls[p]]:
                if (e, q) >= (d, p):
                    break
                n = 0
                while p + n < len(ls) and q + n < len(seqs[e]) and seqs[e][q + n] == ls[p + n]:
                    n += 1
                best = max(best, n)
            if best and sum(len(x.split()) for x in ls[p : p + best]) >= least:
                reach = max(reach, p + best)
            if reach <= p:
                kept.append(ls[p])
        out.append(None if rows[d][1] is None else "\n".join(kept))
    return out


@pytest.mark.parametrize("least", [0, 2, 5, 50])
def test_line_runs(spark, docs, least):
    rng = random.Random(least)
    rows = [(i, "\n".join(rng.choice(["a b", "c", "d e f", "", "g"]) for _ in range(rng.randint(0, 12)))) for i in range(25)] + [(99, None)]
    if least in (2, 50):
        rows = [(r["doc_id"], r["text"]) for r in docs.orderBy("doc_id").collect()]
    got = {r["doc_id"]: r["text"] for r in linededup.deduplicated(spark.createDataFrame(rows, "doc_id long, text string"), least).collect()}
    assert [got[k] for k, _ in rows] == cleaned(rows, least)


def test_line_runs_on_odd_rows(spark, odd):
    got = linededup.deduplicated(odd.withColumn("pos", F.lit(1)).withColumn("first", F.lit(2)), 2)
    assert got.count() == odd.count() and got.columns == [*odd.columns, "pos", "first", "dedup"]
    by = {r["doc_id"]: r["text"] for r in got.collect()}
    assert by[1] is None and by[6] == "same text here" and by[7] == "" == by[8]
    assert linededup.deduplicated(empty(spark)).isEmpty()


def test_longest_of_all_earlier_copies(spark):
    """Text 3 shares seven lines with text 2 but only four with text 1, where these come first."""
    line = {c: f"{c} {c}{c}" for c in "abcdefgxyz"}
    texts = [(1, "abcd"), (2, "xabcdefg"), (3, "yabcdefgz")]
    rows = spark.createDataFrame([(i, "\n".join(line[c] for c in t)) for i, t in texts], "doc_id long, text string")
    got = {r["doc_id"]: r["text"] for r in linededup.deduplicated(rows, 6).collect()}
    assert got[3] == "\n".join(line[c] for c in "yz") and got[2] == "\n".join(line[c] for c in "xefg")
    named = rows.select(F.concat(F.lit("n"), "doc_id").alias("doc_id"), "text")  # ids that are no numbers
    assert {r["doc_id"][1:]: r["text"] for r in linededup.deduplicated(named, 6).collect()} == {str(k): v for k, v in got.items()}


def test_maximal_runs(spark):
    rows = spark.createDataFrame([(1, "a a\nb b\nc c\nd d"), (2, "x x\na a\nb b\nc c\ny y")], "doc_id long, text string")
    got = {(r["d"], r["pos"]): (r["len"], r["words"], r["first"]["pos"]) for r in linededup.runs(linededup.lines(rows)).collect()}
    assert got[2, 1] == (3, 6, 0) and got[2, 2] == (2, 4, 1) and got[2, 3] == (1, 2, 2) and len(got) == 3


# ---- 9


def test_shards(spark, docs, odd):
    for df in (docs, odd):
        rows = sharding.sharded_documents(df).collect()
        assert len(rows) == df.count()
        slots = defaultdict(list)
        for r in rows:
            slots[r["shard"]].append(r["slot"])
            assert r["grown_shard"] in (r["shard"], 40)
        assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    by = {r["doc_id"]: r for r in sharding.sharded_documents(docs).collect()}
    for r in docs.collect():
        raw = r["text"].encode()
        assert by[r["doc_id"]]["size"] == len(raw) + 16 and by[r["doc_id"]]["text_crc32"] == zlib.crc32(raw)
    ids = spark.range(40_000)
    n = {r["s"]: r["count"] for r in ids.select(sharding.shard_of(["id"], [1.0, 2.0, 0.0, 1.0]).alias("s")).groupBy("s").count().collect()}
    assert set(n) == {0, 1, 3} and abs(n[1] / 40_000 - 0.5) < 0.02
    assert all(r["to_shard"] in (r["from_shard"], 3) for r in sharding.moved(ids, ["id"], [1.0] * 3, [1.0] * 4).collect())
    assert sharding.sharded_documents(empty(spark)).isEmpty()


def test_winner_by_hand(spark, docs):
    """The shard of each document, recomputed from the hashes."""
    import struct

    import xxhash

    def mark(doc_id, shard):
        h = xxhash.xxh64_intdigest(struct.pack("<i", shard), xxhash.xxh64_intdigest(struct.pack("<q", doc_id), 42))
        return 1.0 / -math.log(((h >> 11) + 0.5) / 2**53)

    for r in sharding.sharded_documents(docs.where("doc_id is not null")).collect():
        best = [max(range(n), key=lambda s: (mark(r["doc_id"], s), -s)) for n in (40, 41)]
        assert [r["shard"], r["grown_shard"]] == best


def test_clashing_columns(spark, docs):
    """Helpers' names among a table's own columns change nothing, and stay."""
    names = ("_b", "_r", "_off", "_n", "_gb", "_rank", "_segs", "_seg", "_length", "_letter", "_text", "_g_shard", "segs", "word", "name", "h", "mark")
    few = docs.where("doc_id < 40")
    wide = few.select("*", *[F.lit(f"own {n}").alias(n) for n in names])

    def same(a, b):
        cut = b.select(*a.columns)
        assert a.exceptAll(cut).isEmpty() and cut.exceptAll(a).isEmpty()
        assert b.select(*[F.collect_set(n).alias(n) for n in names if n in b.columns]).first().asDict() == {n: [f"own {n}"] for n in names if n in b.columns}

    same(sharding.assign(few, ["doc_id"], [1.0] * 5), sharding.assign(wide.withColumn("slot", F.lit(-1)), ["doc_id"], [1.0] * 5))
    items = packing.pieces(few, with_ids=False).persist()
    same(packing.place(items), packing.place(items.select("*", *[F.lit(f"own {n}").alias(n) for n in names])))
    field = langid.learn(docs)
    same(langid.predicted(few, field), langid.predicted(wide.withColumn("score", F.lit("x")), field))
    for f in (packing.packed_documents, sharding.sharded_documents, sentencepiece.encoded_documents):
        same(f(few), f(wide))


# ---- 10


def test_recall_by_similarity():
    """Share of pairs with a common mark, by similarity: words replaced at random places."""
    rng = random.Random(5)
    met = defaultdict(list)
    for _ in range(1500):
        n = rng.choice([12, 25, 40, 60, 100, 200, 400])
        a = [f"w{rng.randrange(10**7)}" for _ in range(n)]
        edits = max(1, int(rng.uniform(0, 0.2) * n))
        gone = set(rng.sample(range(n), edits))
        b = [f"e{rng.randrange(10**7)}" if i in gone else w for i, w in enumerate(a)]
        one, two = (set(order_minhash.marks_of(*hashing.words(pa.array([" ".join(t)]), 0, 1))[0].tolist()) for t in (a, b))
        s = 1 - edits / n
        met[0.8 if s < 0.85 else 0.85 if s < 0.9 else 0.9].append(bool(one & two))
    assert sum(met[0.8]) > 0.9 * len(met[0.8]) and sum(met[0.85]) > 0.97 * len(met[0.85]) and sum(met[0.9]) > 0.99 * len(met[0.9])


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def test_banded_distance():
    rng = random.Random(1)
    for _ in range(800):
        a = [rng.randrange(4) for _ in range(rng.randrange(25))]
        b = [rng.randrange(4) for _ in range(rng.randrange(25))] if rng.random() < 0.5 else [x for x in a if rng.random() < 0.85]
        most = rng.randrange(12)
        assert order_minhash.banded_distance(a, b, most) == min(distance(a, b), most + 1)


def test_order_counts():
    def marks(text):
        return order_minhash.sketch(*hashing.words(pa.array([text]), 0, 1))

    a = " ".join(f"w{i}" for i in range(60))
    assert (marks(a) == marks(a.upper())).all()
    halves = a.split()
    assert (marks(a) == marks(" ".join(halves[30:] + halves[:30]))).mean() < 0.7
    assert len(set(marks("x x x x x x x x")[0].tolist())) == order_minhash.SKETCHES


def classes_by_force(rows):
    """Components of all pairs of texts at the similarity or more."""
    words = {k: re.findall(r"[^\x00-\x2f\x3a-\x40\x5b-\x60\x7b-\x7f]+", (t or "").lower()) for k, t in rows}
    root = {k: k for k, _ in rows}

    def top(k):
        while root[k] != k:
            k = root[k]
        return k

    text = dict(rows)
    for (a, ta), (b, tb) in itertools.combinations(rows, 2):
        x, y = words[a], words[b]
        n = max(len(x), len(y))
        if (ta or "") == (tb or "") or (min(len(x), len(y)) >= 0.8 * n > 0 and order_minhash.banded_distance(x, y, order_minhash.within(n, 0.8)) <= order_minhash.within(n, 0.8)):
            p, q = sorted((top(a), top(b)))
            root[q] = p
    return {k: top(k) for k in text}


@pytest.mark.parametrize("direct", [order_minhash.DIRECT, -1])
def test_classes(spark, docs, direct, monkeypatch):
    monkeypatch.setattr(order_minhash, "DIRECT", direct)
    rng = random.Random(3)
    rows = [(r["doc_id"], r["text"][:3000]) for r in docs.orderBy("doc_id").limit(60).collect()]
    passage = " ".join(f"shared{i}" for i in range(70))
    for i in range(40):
        base = rows[rng.randrange(60)][1].split()
        rows.append((1000 + i, " ".join(w if rng.random() > 0.03 else "edit" for w in base)))
        rows.append((2000 + i, passage + " " + " ".join(f"own{rng.randrange(10**6)}" for _ in range(60))))
    got = {r["doc_id"]: r["class_id"] for r in order_minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == classes_by_force(rows)


def test_bare_passages_among_longer_texts(spark):
    """Every text of a bucket has the passage; the two that are little else are near copies of each other only."""
    rng = random.Random(5)
    passage = [f"shared{i}" for i in range(300)]
    rows = [(i, " ".join(passage + [f"own{rng.randrange(10**6)}" for _ in range(rng.randrange(180, 240))])) for i in range(10, 1008)]
    rows += [(1, " ".join(passage)), (2, " ".join("edit" if i % 15 == 7 else w for i, w in enumerate(passage)))]
    got = {r["doc_id"]: r["class_id"] for r in order_minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i: 1 if i == 2 else i for i, _ in rows}


def test_no_pair_of_a_bucket_is_left_out(spark, monkeypatch):
    monkeypatch.setattr(order_minhash, "BLOCK", 16)
    monkeypatch.setattr(order_minhash, "BLOCK_WORDS", 500)
    rng = random.Random(6)
    texts = []
    for i in range(60):
        base = [rng.randrange(40) for _ in range(rng.randrange(4, 30))]
        texts += [base, [x if rng.random() > 0.15 else rng.randrange(40) for x in base]]
    texts.append([7] * 400)
    texts.append([7] * 380)
    h = list(range(len(texts)))
    words = spark.createDataFrame(list(zip(h, texts, strict=True)), "id long, words array<int>")
    members = spark.createDataFrame([(1, x, x, len(t), len(texts)) for x, t in zip(h, texts, strict=True)], "mark long, id long, root long, n int, m long")
    got = [(r["a"], r["b"]) for r in order_minhash._blocked(members.unionByName(members.withColumn("mark", F.lit(2).cast("long"))), words, 0.8).collect()]
    most = lambda x, y: order_minhash.within(max(len(x), len(y)), 0.8)
    want = [(h[i], h[j]) for i, j in itertools.combinations(range(len(texts)), 2) if distance(texts[i], texts[j]) <= most(texts[i], texts[j])]

    def joined(links):
        root = list(h)
        for i, j in links:
            old, new = max(root[i], root[j]), min(root[i], root[j])
            root = [new if r == old else r for r in root]
        return root

    assert set(got) <= set(want) and len(got) == len(set(got)) and joined(got) == joined(want) and len(want) > 20


def rows_compared(spark, monkeypatch, texts):
    """Links of texts in a bucket of their own classes, and the rows dealt to the tasks that compare them."""
    monkeypatch.setattr(order_minhash, "BLOCK", 16)
    words = spark.createDataFrame(list(enumerate(texts)), "id long, words array<int>")
    members = spark.createDataFrame([(1, i, i, len(t), len(texts)) for i, t in enumerate(texts)], "mark long, id long, root long, n int, m long")
    dealt, kind = [], type(words.groupBy("id"))
    with monkeypatch.context() as m:
        m.setattr(kind, "applyInArrow", lambda self, *a, real=kind.applyInArrow: dealt.append(self._df.count()) or real(self, *a))
        return {(r["a"], r["b"]) for r in order_minhash._blocked(members, words, 0.8).collect()}, dealt[-1]


def test_rows_of_a_large_bucket_follow_its_size(spark, monkeypatch):
    """Unlike texts with a passage: twice as many make about twice the rows, and near copies are still found."""
    rng = random.Random(8)
    made = []
    for size in (300, 600):
        texts = [list(range(12)) + [rng.randrange(10**6) for _ in range(18)] for _ in range(size)]
        for i in range(20):
            gone = set(rng.sample(range(30), 6))
            texts[2 * i + 1] = [rng.randrange(10**6) if j in gone else w for j, w in enumerate(texts[2 * i])]
        links, rows = rows_compared(spark, monkeypatch, texts)
        assert links == {(2 * i, 2 * i + 1) for i in range(20)}
        made.append(rows)
    assert made[1] < 2.5 * made[0] and made[1] < 10 * 600


def test_texts_too_different_in_length_make_no_rows(spark, monkeypatch):
    rng = random.Random(8)
    texts = [[rng.randrange(50) for _ in range(20 if i % 2 else 80)] for i in range(40)]
    words = spark.createDataFrame(list(enumerate(texts)), "id long, words array<int>")
    assert rows_compared(spark, monkeypatch, [t for t in texts if len(t) == 20])[1] > 0
    members = spark.createDataFrame([(1, i, i % 2, len(t), 40) for i, t in enumerate(texts)], "mark long, id long, root long, n int, m long")
    assert order_minhash._dealt(members, 0.8).isEmpty() and order_minhash._blocked(members, words, 0.8).isEmpty()


def test_scattered_edits_and_few_words(spark):
    """Words replaced at random places, up to the similarity itself, and texts of few words."""
    rng = random.Random(9)
    rows, share = [], {}
    for i in range(600):
        a = [f"w{rng.randrange(10**7)}" for _ in range(100)]
        share[i] = (5, 10, 15, 17)[i % 4]
        gone = set(rng.sample(range(100), share[i]))
        rows += [(2 * i, " ".join(a)), (2 * i + 1, " ".join(f"e{rng.randrange(10**7)}" if j in gone else w for j, w in enumerate(a)))]
    few = ["a1 a2 a3 a4 a5 a6", "a1 a2 a3 a4 a5 a6 a7", "b1 b2 b3 b4 b5 b6 b7 b8 b9", "b1 b2 b3 b4 edit b6 b7 b8 b9", "c1 c2 c3 c4 c5", "c1 c2 edit c4 c5", "d1 d2 d3 d4", "d1 d2 d3 edit"]
    rows += [(5000 + i, t) for i, t in enumerate(few)]
    got = {r["doc_id"]: r["class_id"] for r in order_minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for s, least in ((5, 0.99), (10, 0.99), (15, 0.95), (17, 0.9)):  # edits in a hundred words
        found = [got[2 * i] == got[2 * i + 1] for i in share if share[i] == s]
        assert sum(found) >= least * len(found), (s, sum(found) / len(found))
    assert [got[5000 + i] for i in range(8)] == [5000, 5000, 5002, 5002, 5004, 5004, 5006, 5007]


def test_near_copies_without_doc_ids(spark):
    a, b = ([f"{p}{i}" for i in range(60)] for p in "ab")
    near = lambda w: " ".join(["edit", *w[1:]])
    rows = [(None, " ".join(a)), (None, near(a)), (None, " ".join(b)), (7, near(b)), (8, "another text")]
    got = sorted((r["doc_id"] or 0, r["class_id"] or 0, r["class_size"]) for r in order_minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert [x[2] for x in got] == [2, 2, 2, 2, 1] and [x[1] for x in got] == [0, 0, 7, 7, 8]


def test_classes_on_odd_rows(spark, odd):
    got = order_minhash.near_duplicates(odd.withColumn("mark", F.lit(1)).withColumn("h", F.lit(2))).collect()
    assert len(got) == odd.count()
    assert {r["class_id"] for r in got if r["doc_id"] in (6, 7, 8)} == {6} and {r["class_size"] for r in got if r["doc_id"] == 8} == {4}
    kept = order_minhash.kept(odd.withColumn("h", F.lit(2)).withColumn("_h", F.lit(3)).withColumn("_id", F.lit(4)))
    assert kept.columns[-3:] == ["h", "_h", "_id"] and {(r["_h"], r["_id"]) for r in kept.collect()} == {(3, 4)}
    assert sorted(r["doc_id"] or 0 for r in kept.collect()) == [0, 1, 3, 5, 6, 9, 10]
    assert order_minhash.near_duplicates(empty(spark)).isEmpty()
    with pytest.raises(ValueError):
        order_minhash.near_duplicates(odd, 0)
