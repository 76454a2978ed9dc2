"""Suffix arrays, components, vectors, URLs, toxicity, tokens and the pipeline."""

import math
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from haloframe.llm import topk_search as tk
from haloframe.llm import toxicity as tox
from haloframe.llm import url_filter as uf
from haloframe.llm.components import connected_components
from haloframe.llm.suffix_array import common_prefixes, suffix_array

SMALL = "/root/testdata/sf0.001"


def test_suffix_arrays():
    rng = random.Random(3)
    texts = [[], [0], [1, 1, 1], [0, 1, 0, 1, 0], list(b"mississippi"), list(b"banana")]
    texts += [[rng.randrange(k) for _ in range(n)] for k in (1, 2, 3, 9) for n in range(25)]
    texts += [[rng.randrange(3) for _ in range(6)] * 7 for _ in range(10)]
    for x in texts:
        want = sorted(range(len(x)), key=lambda i: x[i:])
        got = suffix_array(np.array(x, np.int64))
        assert got.tolist() == want
        for r, p in enumerate(common_prefixes(np.array(x), got).tolist()):
            if r:
                a, b = x[want[r - 1] :], x[want[r] :]
                assert p == next((k for k in range(min(len(a), len(b))) if a[k] != b[k]), min(len(a), len(b)))


def test_components(spark):
    rng = random.Random(1)
    edges = [(rng.randrange(80), rng.randrange(80)) for _ in range(60)] + [(100 + i, 101 + i) for i in range(30)] + [(200, 200 + i) for i in range(30)] + [(5, None), (None, 7)]
    up = {}

    def find(x):
        up.setdefault(x, x)
        while up[x] != x:
            x = up[x]
        return x

    for a, b in edges:
        if a is not None and b is not None and a != b:
            a, b = find(a), find(b)
            up[max(a, b)] = min(a, b)
    got = {r[0]: r[1] for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: find(x) for x in up}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


@pytest.mark.parametrize("chunk", [1, 7, 40, 1000])
def test_components_of_contracted_edges(spark, chunk):
    rng = random.Random(5)
    name = lambda x: bytes([x * 7 % 256, x, 0])
    edges = [(name(i), name(i + 1)) for i in range(30)] + [(name(rng.randint(40, 120)), name(rng.randint(40, 120))) for _ in range(60)]
    edges += [(None, name(3)), (name(4), name(4)), edges[0]]
    least = {x: x for e in edges if None not in e and e[0] != e[1] for x in e}
    for _ in least:
        for a, b in edges:
            if a in least and b in least:
                least[a] = least[b] = min(least[a], least[b])
    rng.shuffle(edges)
    df = spark.createDataFrame(edges, "a binary, b binary").repartition(3)
    got = [(bytes(r[0]), bytes(r[1])) for r in connected_components(df, "cc", chunk).collect()]
    assert sorted(got) == sorted(least.items())
    assert connected_components(df.where("a is null"), "cc", chunk).count() == 0


def test_top_k_on_odd_vectors(spark):
    rng = np.random.default_rng(2)
    rows = [(i, [float(x) for x in rng.normal(size=4) * rng.exponential(2)]) for i in range(90)]
    rows += [(100, [0.0] * 4), (101, None), (102, [1.0, None, 0.0, 0.0]), (103, [float("nan")] * 4), (104, [float("inf"), 0.0, 0.0, 0.0]), (105, rows[3][1]), (106, rows[3][1]), (120, [1.0, 2.0]), (None, [1.0] * 4)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").where(tk.usable(F.col("embedding")) & F.col("vec_id").isNotNull())
    got = {}
    for bucket in (7, 4096):
        out = tk.top_k(df.select("vec_id", tk.integer_components(F.col("embedding")).alias("v")), F.col("vec_id") % 20 == 0, 5, bucket)
        got[bucket] = sorted(map(tuple, out.collect()))
    vectors = {i: [math.floor(64 * float(np.float32(x))) for x in v] for i, v in rows if i is not None and i not in (101, 102, 103, 104)}
    want = []
    for q in vectors:
        if q % 20 == 0:
            scored = sorted((-sum(a * b for a, b in zip(vectors[q], v)), i) for i, v in vectors.items() if i != q)[:5]
            want += [(q, r + 1, i, -s) for r, (s, i) in enumerate(scored)]
    assert got[7] == got[4096] == sorted(want)
    empty = spark.createDataFrame([], "vec_id long, v array<long>")
    assert tk.top_k(empty, F.col("vec_id") % 20 == 0).count() == 0


def test_top_k_of_large_components_saturates(spark):
    rows = [(0, [3e20, 1.0]), (20, [3e20, 2.0]), (1, [-3e20, 0.0]), (2, [1.0, 1.0]), (3, [1e7, 1e7]), (4, [2e16, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("score", F.lit("clash"))
    got = [tuple(r) for r in tk.top_k(df.select("vec_id", tk.integer_components(F.col("embedding")).alias("v")), F.col("vec_id") % 20 == 0, 5).collect()]
    most = (1 << 63) - 1
    whole = {i: [max(-most - 1, min(most, math.floor(64 * x))) for x in v] for i, v in rows}
    want = []
    for q in (0, 20):
        scored = sorted((-max(-most, min(most, sum(a * b for a, b in zip(whole[q], v)))), i) for i, v in whole.items() if i != q)[:5]
        want += [(q, r + 1, i, -s) for r, (s, i) in enumerate(scored)]
    assert sorted(got) == sorted(want)


def test_urls(spark):
    link = lambda u: f'<html><LINK rel="canonical" href="{u}"></html>'
    rows = [
        (1, "http://Sub.Example.COM/de/x?q=1", link("http://alias.net/a")),  # blocked by rule
        (2, "https://alias.net/a/", None),  # alias of 1 by another spelling
        (3, "http://third.net/b", '<meta http-equiv="refresh" content="0; url=http://alias.net/a#top">'),
        (4, "http://good.org/x", link("http://alias4.net/z")),  # allowed by rule
        (5, "http://alias4.net/z", link("http://bad.com/de/1")),  # alias of an allowed and a blocked page
        (6, "http://bad.com/de/1", None),
        (7, None, None),
        (8, "no scheme", None),
        (9, "http://www.example.org/en/12?utm_source=a", None),
        (10, "http://nice.com/fr/", None),
        (10, "http://nice.com/fr/", None),
        (11, "http://com/fr/x", None),
        (12, "http://telecom/fr/x", None),
    ]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("host", F.lit("taken"))
    out = uf.judge_pages(df)
    got = {r["page_id"]: (r["host_"], r["path"], r["rule"], r["verdict"]) for r in out.collect()}
    assert out.count() == len(rows)
    assert got[1] == ("sub.example.com", "/de/x", "com/de/", "block")
    assert got[2][2:] == (None, "block") and got[3][2:] == (None, "block")
    assert got[4][2:] == ("org/", "allow") and got[5][2:] == (None, "allow") and got[6][2:] == ("com/de/", "block")
    assert got[7] == ("", "", None, "allow") and got[8] == ("", "", None, "allow")
    assert got[9][2:] == ("example.org/en/1", "block")
    assert got[10][3] == got[11][3] == "allow" and got[11][2] == "com/fr/" and got[12][2] is None
    assert uf.judge_pages(df.where("false")).count() == 0


def test_urls_of_relative_links(spark):
    link = lambda u: f'<html><link href="{u}" rel="canonical"></html>'
    forms = [  # target as written on http://w{i}.net/a/b?k=1, path and query of the page meant
        (link("/es/7"), "/es/7"),
        (link("c.html"), "/a/c.html"),
        (link("../x/./y"), "/x/y"),
        (link("?p=1&amp;q=2"), "/a/b?p=1&q=2"),
        (link("//w{i}.net/z"), "/z"),
        (link("http://w{i}.net/d?p=1&amp;q=2"), "/d?p=1&q=2"),
        (link("/e?p=1&#38;q=2&#x26;r=3"), "/e?p=1&q=2&r=3"),
        ('<meta http-equiv="refresh" content="0;url=page.html">', "/a/page.html"),
        ("<META content='5; URL=/f?p=1&amp;q=2' http-equiv=refresh>", "/f?p=1&q=2"),
        ('<base href="/deep/er/"><link rel=canonical href=g>', "/deep/er/g"),
        ('<link rel="canonical" href="/h?a>b">', "/h?a>b"),
    ]
    rows = []
    for i, (html, meant) in enumerate(forms):
        rows.append((2 * i, f"http://w{i}.net/a/b?k=1", html.replace("{i}", str(i))))
        rows.append((2 * i + 1, f"http://w{i}.net{meant}", link(f"http://bad{i}.com/de/1")))
        rows.append((1000 + i, f"http://bad{i}.com/de/1", None))
    rows += [(900, "http://lone.net/a", link("mailto:x@bad0.com/de/1")), (901, None, link("/de/1")), (902, "http://lone.net/b", '<link rel="alternate" href="http://bad0.com/de/1">')]
    out = uf.judge_pages(spark.createDataFrame(rows, "page_id long, url string, html string"))
    got = {r["page_id"]: r["verdict"] for r in out.collect()}
    assert [got[2 * i] for i in range(len(forms))] == ["block"] * len(forms)
    assert got[900] == got[901] == got[902] == "allow"


def test_toxicity(spark):
    rng = random.Random(0)
    words = ["w" + "".join(rng.choice("abcdefghij") for _ in range(5)) for _ in range(400)]
    sentence = lambda: " ".join(rng.choice(words) for _ in range(9))
    rows, labels = [], []
    for i in range(900):
        s = [sentence() for _ in range(rng.randint(1, 8))]
        bad = i % 3 == 0
        if bad:
            s[rng.randrange(len(s))] += rng.choice([" rotten", " vile fool", " wretched"])
        rows.append((i, ". ".join(s)))
        labels.append((i, int(bad)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    model = tox.fit(docs, spark.createDataFrame(labels, "doc_id long, toxic int"))
    scored = {r["doc_id"]: r for r in tox.score_documents(docs, model, locate=0.5).collect()}
    held = [i for i in range(900) if zlib.crc32(str(i).encode()) % 4 == 2]
    right = sum((scored[i]["score"] >= tox.THRESHOLD) == bool(labels[i][1]) for i in held)
    assert right / len(held) > 0.97
    for i in held:
        if labels[i][1] and scored[i]["score"] >= 0.9:
            assert any(w in x["sentence"] for x in scored[i]["offending"] for w in ("rotten", "vile", "fool", "wretched"))
    odd = spark.createDataFrame([(1, None), (2, ""), (3, " \n"), (None, "vile fool")], "doc_id long, text string")
    got = {r["doc_id"]: r["score"] for r in tox.score_documents(odd, model).collect()}
    assert got[1] == got[2] == got[3] == 0.0 and got[None] > 0.9
    nothing = tox.fit(docs, spark.createDataFrame([], "doc_id long, toxic int"))
    assert max(r["score"] for r in tox.score_documents(docs.limit(5), nothing).collect()) < 1e-12


def test_scores_and_training_against_plain_loops():
    rng = random.Random(5)
    words = ["tree", "house", "river", "stone", "cloud", "bread", "rotten", "vile"]
    texts, labels = [], []
    for i in range(120):
        s = [[rng.choice(words[:6]) for _ in range(4)] for _ in range(rng.randint(1, 4))]
        if i % 3 == 0:
            s[rng.randrange(len(s))].append(rng.choice(words[6:]))
        texts.append(". ".join(map(" ".join, s)))
        labels.append(int(i % 3 == 0))
    model = tox.train(texts, labels)
    for t in texts:
        none = math.prod(1 - p for _, _, p in model.sentence_scores(t))
        assert model.score(t) == pytest.approx(1 - none, abs=1e-12)
    # the same gradient steps, document by document and sentence by sentence
    split = [[x.split() for x in t.split(". ")] for t in texts]
    held = {w: [sum(any(w in (f for x in s for f in tox.features(x)) for s in d) for d, y in zip(split, labels) if y == c) for c in (0, 1)] for w in model.weights}
    n = [labels.count(0), labels.count(1)]
    w = {f: math.log((k[1] + 0.5) / (n[1] + 1)) - math.log((k[0] + 0.5) / (n[0] + 1)) for f, k in held.items()}
    start, bias, moments = dict(w), -6.0, {f: [0.0, 0.0] for f in [*w, None]}
    for step in range(1, tox.EPOCHS + 1):
        grad = {f: tox.RIDGE * (w[f] - start[f]) for f in w} | {None: 0.0}
        for d, y in zip(split, labels):
            counts = [[f for x in s for f in tox.features(x) if f in w] for s in d]
            p = [1 / (1 + math.exp(-(bias + sum(w[f] for f in c)))) for c in counts]
            none = math.prod(1 - x for x in p)
            for x, c in zip(p, counts):
                g = x * (-none / max(1 - none, 1e-12) if y else 1.0) / len(labels)
                for f in [*c, None]:
                    grad[f] += g
        for f, g in grad.items():
            m = moments[f]
            m[0], m[1] = 0.9 * m[0] + 0.1 * g, 0.999 * m[1] + 0.001 * g * g
            move = tox.RATE * (m[0] / (1 - 0.9**step)) / (math.sqrt(m[1] / (1 - 0.999**step)) + 1e-8)
            if f is None:
                bias -= move
            else:
                w[f] -= move
    assert set(w) and model.bias == pytest.approx(bias, rel=1e-5)
    assert model.weights == pytest.approx(w, rel=1e-5)


def test_toxicity_bounds_its_sample_by_whole_texts(spark):
    rows = [(i, f"plain words of text {i} " * 3 + "vile rotten " * (i % 2)) for i in range(40)] + [(40, "long tail " * 50_000 + "vile")]
    labels = spark.createDataFrame([(i, i % 2) for i in range(40)] + [(40, 1)], "doc_id long, toxic int")
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("toxic", F.lit("clash"))
    kept = tox.fit(docs.drop("toxic"), labels, class_chars=3000)
    assert "long" not in kept.weights and "tail" not in kept.weights
    empty = docs.drop("toxic").limit(0)
    assert tox.fit(empty, labels).weights == {} and tox.score_documents(empty, kept).count() == 0
    assert tox.score_documents(docs, kept).columns == ["doc_id", "score"]


def test_toxicity_is_fitted_alike_whatever_an_id_repeats(spark):
    rng = random.Random(1)
    rows = [(i, " ".join("w" + "".join(rng.choice("abcdefghij") for _ in range(5)) for _ in range(30)) + " rotten" * (i % 3 == 0)) for i in range(300)]
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(300)], "doc_id long, toxic int")
    often = next(r for r in rows if zlib.crc32(str(r[0]).encode()) % 4 != 2)
    once = tox.fit(spark.createDataFrame(rows, "doc_id long, text string"), labels, 250)
    many = spark.createDataFrame([(often[0], None)] + [often] * 3000 + rows, "doc_id long, text string")
    assert "rotten" in once.weights and tox.fit(many, labels, 250) == once


def test_toxicity_separates_held_out_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet("/root/testdata/sf0.1/labels.parquet")
    out = tox.op6_toxicity(spark, "/root/testdata/sf0.1").join(labels, "doc_id").where("held_out").collect()
    hit = sum(r["predicted"] and r["toxic"] for r in out)
    assert docs.count() and hit >= 0.8 * sum(r["toxic"] for r in out) and hit >= 0.8 * sum(r["predicted"] for r in out)


def test_tokens_equal_the_public_tokenizer():
    _tokenizer_assets = pytest.importorskip("haloframe._tokenizer_assets")
    from tokenizers import Tokenizer

    from haloframe.llm.tokens import encoder

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    texts = ["", " ", "a", " a b", "a  b", "a \n b", "tab\tx", "it's I'LL <|endoftext|> 12345 é x", "x\r\ny", "end ", "\n\n", "don't  stop", "a\xa0b c", "日本 語"]
    texts += ["<|endoftext|>", "a <|endoftext|> b", "<|endoftext|><|endoftext|>  x", "no <|endoftext| > one", "y " * 300_000 + "<|endoftext|> long"]
    for x in texts:
        assert np.frombuffer(encoder().document(x), "<u4").tolist() == t.encode(x, add_special_tokens=False).ids, x


def test_pipeline(spark):
    import corpus_pipeline as cp

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    cols = docs.columns
    good = cp.quality(spark, docs, SMALL)
    assert good.columns == cols and 0 < good.count() < docs.count()
    short = cp.lines(spark, good, SMALL)
    assert short.columns == cols and short.where("n_chars <> length(text)").count() == 0
    single = cp.near_duplicates(spark, short, SMALL)
    assert single.columns == cols and single.select("doc_id").distinct().count() == single.count() <= short.count()
    mixed = cp.mixture(spark, single, SMALL)
    assert mixed.columns == cols and mixed.groupBy("doc_id").count().where("count > 3").count() == 0
    packed = cp.packing(spark, mixed, SMALL)
    assert packed.groupBy("sequence_id").agg(F.sum("length").alias("n")).where("n > 1024").count() == 0
    assert packed.where("start = 0").count() == mixed.count()
    assert [n for n, _ in cp.STAGES] == ["quality rules", "line dedup", "n-gram Jaccard join", "mixing sources", "packing"]


def test_pipeline_stages_against_brute_force(spark, duck):
    import re

    import corpus_pipeline as cp
    from haloframe.llm import quality_rules as qr
    from haloframe.llm.tokens import encoder

    word = re.compile(r"[^\x20\x09-\x0D]+")
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    kept = cp.quality(spark, docs, SMALL)
    want = {r[0] for r in duck.sql(f"SELECT doc_id FROM ({qr.SQL['op1_quality_rules']}) WHERE kept").fetchall()}
    rows = sorted(kept.collect(), key=lambda r: r["doc_id"])
    assert {r["doc_id"] for r in rows} == want

    seen, left = set(), {}
    for r in rows:
        own = [x for x in r["text"].split("\n") if word.search(x)]
        gone = set()
        for a in range(len(own)):
            for k in (1, 2, 3):
                run = tuple(own[a : a + k])
                if len(run) == k:
                    keys = [("run", run)] * (k == 3 or sum(len(word.findall(x)) for x in run) >= 50) + [("whole", run)] * (k == len(own) < 3)
                    if seen.intersection(keys):
                        gone.update(range(a, a + k))
                    seen.update(keys)
        lines = [x for i, x in enumerate(own) if i not in gone]
        if lines or not gone:
            left[r["doc_id"]] = lines
    short = cp.lines(spark, kept, SMALL).collect()
    assert {r["doc_id"]: [x for x in r["text"].split("\n") if word.search(x)] for r in short} == left

    texts = {r["doc_id"]: r["text"] for r in short}
    sets = {}
    for d, t in texts.items():
        w = re.sub("[A-Z]", lambda m: m[0].lower(), t).encode().split()
        sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or {tuple(w)}
    up = {d: d for d in sets}

    def find(d):
        while up[d] != d:
            d = up[d]
        return d

    for a in sorted(sets):
        for b in sorted(sets):
            if a < b and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                up[max(x, y)] = min(x, y)
    single = cp.near_duplicates(spark, spark.createDataFrame(short, docs.schema), SMALL)
    assert {r["doc_id"] for r in single.collect()} == {find(d) for d in sets}

    mixed = cp.mixture(spark, single, SMALL)
    packed = cp.packing(spark, mixed, SMALL).collect()
    copies = {r["doc_id"]: r["count"] for r in mixed.groupBy("doc_id").count().collect()}
    tokens = sum(n * (len(encoder().document(texts[d])) // 4 + 1) for d, n in copies.items())
    assert sum(r["length"] for r in packed) == tokens


def test_pipeline_stages_on_odd_tables(spark, docs, none):
    import corpus_pipeline as cp

    for name, stage in cp.STAGES:
        assert stage(spark, none, SMALL).count() == 0, name
        assert stage(spark, docs, SMALL).count() >= 0, name
        if name != "packing":
            assert stage(spark, docs, SMALL).columns == docs.columns, name


def test_queries_against_sql(spark, duck):
    from haloframe.llm import registry

    for name, sql in registry.SQL.items():
        got = registry.QUERIES[name](spark, SMALL).toPandas()
        want = duck.sql(sql).df()
        cols = sorted(got.columns)
        assert cols == sorted(want.columns)
        key = lambda f: sorted(repr([None if v is None or v != v else v.item() if hasattr(v, "item") else v for v in r]) for r in f[cols].itertuples(index=False))
        assert key(got) == key(want), name
