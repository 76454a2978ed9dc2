"""Operators on texts against brute force, on a corpus with every edge case; clashing columns and empty tables too."""

import hashlib
import random
import re
import struct
import zlib
from collections import Counter

import pytest

from haloframe.llm import components
from haloframe.llm import jaccard_join as jj
from haloframe.llm import line_dedup as ld
from haloframe.llm import mixing, packing, substring_dedup, suffix_dedup
from haloframe.llm import quality_rules as qr

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def pairs(docs):
    return [(r["doc_id"], r["text"]) for r in docs.collect()]


def as_rows(df, *cols):
    return sorted((tuple(r[c] for c in cols) for r in df.collect()), key=repr)


def test_quality_rules(docs, clash, none):
    want = []
    for doc_id, text in pairs(docs):
        t = text or ""
        w = WORD.findall(t)
        count = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
        hit = {i + k for i in range(len(w) - 2) if count[tuple(w[i : i + 3])] > 1 for k in range(3)}
        seen, dup = set(), 0
        for x in t.split("\n"):
            if WORD.search(x):
                dup += x in seen
                seen.add(x)
        want.append((doc_id, len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), dup, len(hit), len(w) < 50 or 100 * len(hit) > 50 * len(w)))
    cols = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"]
    got = qr.quality_rules(docs)
    assert as_rows(got, *cols) == sorted(want, key=repr)
    assert all(not (r["base_failed"] and r["kept"]) for r in got.collect())
    assert got.where("kept").count() > 5
    both = qr.quality_rules(clash)
    assert {"n_words_", "tokens", "kept_"} <= set(both.columns) and both.count() == docs.count()
    assert qr.quality_rules(none).count() == 0


def brute_lines(rows, window):
    docs = sorted({r: None for r in rows}, key=lambda r: (r[0] is not None, r[0] or 0))
    seen, out = {}, {}
    numbered = {}
    for d in docs:
        lines = (d[1] or "").split("\n")
        numbered[d] = [i for i, x in enumerate(lines) if WORD.search(x)]
        kept = [lines[i] for i in numbered[d]]
        gone = set()
        for j in range(len(kept) - window + 1):
            key = tuple(kept[j : j + window])
            if key in seen:
                gone |= {numbered[d][j + k] for k in range(window)}
            seen.setdefault(key, d)
        out[d] = None if d[1] is None else "\n".join(x for i, x in enumerate(lines) if i not in gone)
    return out


def test_line_dedup(docs, clash, none):
    known = docs.where("doc_id is not null")  # two texts without an id have no order of their own in the brute force
    rows = pairs(known)
    want = brute_lines(rows, ld.WINDOW)
    got = as_rows(ld.dedup_lines(known), "doc_id", "text")
    assert got == sorted(((d[0], want[d]) for d in rows), key=repr)
    assert as_rows(ld.dedup_lines(known, 1), "doc_id", "text") == sorted(((d[0], brute_lines(rows, 1)[d]) for d in rows), key=repr)
    assert ld.dedup_lines(clash).count() == docs.count()
    assert ld.dedup_lines(none).count() == 0


def test_line_dedup_counts_words_and_short_documents(spark):
    long = [" ".join(f"{c}{i}" for i in range(60)) for c in "abc"]
    half = [" ".join(f"{c}{i}" for i in range(26)) for c in "de"]
    texts = ["\n".join(["start", long[0], "middle", *half, "end"]), "\n".join(["other", long[0], "lines"]), "\n".join(["more", "", *half, "here"])]
    texts += [long[1], "\n" + long[1], half[0], half[0] + "\nalone", "few words", "few words", "few words\n\nof two lines", "few words\nof two lines", "few words\nand others"]
    texts += ["\n".join([long[2], "tail"]), "\n".join([long[2], "tail", "more of it"])]
    rng = random.Random(4)
    texts += ["\n".join(rng.choice([*long, *half, "few words", "end", "tail", ""]) for _ in range(rng.randint(1, 6))) for _ in range(40)]
    lines = [[x for x in t.split("\n") if x.strip()] for t in texts]
    want, seen = [], set()
    for own in lines:  # ids rise with the row, texts of one id are single
        gone = set()
        for a in range(len(own)):
            for b in range(a + 1, len(own) + 1):
                run = tuple(own[a:b])
                n = sum(len(x.split()) for x in run)
                keys = [("run", run)] * (len(run) >= 3 or n >= 50) + [("whole", run)] * (len(run) == len(own) < 3)
                if seen.intersection(keys):
                    gone.update(range(a, b))
                seen.update(keys)
        want.append([x for i, x in enumerate(own) if i not in gone])
    out = ld.dedup_lines(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)).collect()
    got = {r["doc_id"]: r for r in out}
    for i, own in enumerate(want):
        assert [x for x in got[i]["text"].split("\n") if x.strip()] == own
        assert (got[i]["n_lines"], got[i]["n_removed_lines"]) == (len(lines[i]), len(lines[i]) - len(own))
    assert want[1:3] == [["other", "lines"], ["more", "here"]] and want[4] == [] and want[6] and want[8] == want[10] == [] and want[13] == ["more of it"]


def test_packing_round_trip(docs, clash, none):
    _tokenizer_assets = pytest.importorskip("haloframe._tokenizer_assets")
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    special = docs.sparkSession.createDataFrame([(900, "a <|endoftext|> b<|endoftext|>", "en", "s", 30)], docs.schema)
    docs, clash = docs.unionByName(special), clash.unionByName(special, allowMissingColumns=True)
    got = packing.pack(docs, keep_ids=True).collect()
    texts = Counter()
    for doc_id, text in pairs(docs):
        ids = t.encode(text or "", add_special_tokens=False).ids + [0]
        texts[doc_id, struct.pack(f"<{len(ids)}I", *ids)] += 1
    found = Counter()
    pieces = sorted(got, key=lambda r: (r["doc_id"] is None, r["doc_id"], r["doc_tokens"], r["start"]))
    total = Counter()
    for r in pieces:
        assert zlib.crc32(r["ids"]) == r["ids_crc32"] and len(r["ids"]) == 4 * r["length"]
        total[r["doc_id"], r["doc_tokens"], r["start"], bytes(r["ids"])] += 1
    for (doc_id, raw), n in texts.items():
        for start in range(0, len(raw) // 4, 1024):
            assert total[doc_id, len(raw) // 4, start, raw[4 * start : 4 * (start + 1024)]] >= n
        found[doc_id] += n * -(-len(raw) // 4096)
    assert len(got) == sum(found.values())
    sequences = {}
    for r in got:
        sequences.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for s in sequences.values():
        at = 0
        for offset, length in sorted(s):
            assert offset == at
            at += length
        assert at <= 1024
    assert packing.pack(clash.select("doc_id", "text")).count() == len(got)
    assert packing.pack(none).count() == 0


def test_histogram_packing_wastes_little():
    histogram = {n: 1 + n % 7 for n in range(1, 1025)}
    patterns = packing.pack_histogram(histogram)
    placed = Counter()
    for count, lengths in patterns:
        assert sum(lengths) <= 1024
        for n in lengths:
            placed[n] += count
    assert placed == Counter(histogram)
    tokens = sum(n * c for n, c in histogram.items())
    assert sum(c for c, _ in patterns) * 1024 < 1.02 * tokens


def test_mixing(docs, clash, none):
    rows = docs.collect()
    got = mixing.mix(docs).collect()
    assert len(got) == len(rows) and all(0 <= r["copies"] <= 3 for r in got)
    again = mixing.mix(docs.repartition(5)).collect()
    assert sorted(map(repr, got)) == sorted(map(repr, again))
    size = lambda r: len(WORD.findall(r["text"] or ""))
    totals = Counter()
    for r in rows:
        totals[r["source"]] += size(r)
    order = sorted(totals, key=lambda s: (s is None, s or ""))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    total, target, open_ = sum(totals.values()), {}, set(order)
    while True:
        rest = total - sum(target.values())
        full = {s for s in open_ if rest * weight[s] / sum(weight[x] for x in open_) >= 3 * totals[s]}
        if not full:
            break
        target |= {s: 3 * totals[s] for s in full}
        open_ -= full
    rest = total - sum(target.values())
    target |= {s: rest * weight[s] / sum(weight[x] for x in open_) for s in open_}
    largest = max(map(size, rows))
    for s in order:
        taken = sum(size(r) * r["copies"] for r in got if r["source"] == s)
        assert abs(taken - target[s]) <= largest
    out = mixing.mix(clash)
    assert "copies_" in out.columns and out.count() == len(rows)
    assert mixing.mix(none).count() == 0


@pytest.mark.parametrize("limit", [3, jj.PAGE])
@pytest.mark.parametrize("sim", [jj.Similarity(), jj.Similarity(5, 80)])
def test_jaccard_classes(docs, sim, limit, monkeypatch):
    monkeypatch.setattr(jj, "PAGE", limit)
    monkeypatch.setattr(jj, "FIRST_PARTNERS", 1)
    def shingles(t):
        w = re.sub("[A-Z]", lambda m: m[0].lower(), t or "").encode().split()
        return frozenset(tuple(w[i : i + sim.shingle]) for i in range(len(w) - sim.shingle + 1)) if len(w) >= sim.shingle else frozenset([tuple(w)] if w else [])

    rows = pairs(docs)
    sets = [shingles(t) for _, t in rows]
    up = list(range(len(rows)))

    def find(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= sim.percent * len(sets[i] | sets[j]):
                up[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(d, least.get(find(i), d))
    want = sorted(((d, len(sets[i]), least.get(find(i)) if sets[i] else d) for i, (d, _) in enumerate(rows)), key=repr)
    assert as_rows(jj.jaccard_components(docs, sim), "doc_id", "n_shingles", "component_id") == want


def test_one_of_each_class(docs, clash, none):
    kept = jj.one_of_each_class(clash)
    assert kept.columns == clash.columns
    left = jj.jaccard_components(docs, jj.Similarity(5, 80))
    groups = left.where("class_id is not null").select("class_id").distinct().count()
    blank = left.where("class_id is null").count()
    assert kept.count() == groups + blank
    assert jj.one_of_each_class(none).count() == 0


def brute_windows(units, length):
    count = Counter()
    for u in units:
        count.update(u[i : i + length] for i in range(len(u) - length + 1))
    out = []
    for u in units:
        mask = [False] * len(u)
        for i in range(len(u) - length + 1):
            if count[u[i : i + length]] > 1:
                mask[i : i + length] = [True] * length
        out.append(mask)
    return out


def test_substring_dedup(docs, clash, none):
    rows = pairs(docs)
    units = [tuple((t or "").encode().split()) for _, t in rows]
    want = []
    for (d, _), u, mask in zip(rows, units, brute_windows(units, 35)):
        kept = [w for w, gone in zip(u, mask) if not gone]
        want.append((d, len(u), sum(mask), hashlib.sha256(b" ".join(kept)).hexdigest()))
    assert as_rows(substring_dedup.dedup_substrings(clash.select("doc_id", "text")), "doc_id", "n_words", "n_removed", "kept_sha256") == sorted(want, key=repr)
    assert substring_dedup.dedup_substrings(none).count() == 0


@pytest.mark.parametrize("group", [600, suffix_dedup.GROUP_BYTES])
def test_suffix_dedup(docs, none, group):
    rows = pairs(docs)
    units = [(t or "").encode() for _, t in rows]
    want = []
    for (d, _), u, mask in zip(rows, units, brute_windows(units, 400)):
        kept = bytes(b for b, gone in zip(u, mask) if not gone)
        spans = sum(m and (i == 0 or not mask[i - 1]) for i, m in enumerate(mask))
        want.append((d, len(u), sum(mask), spans, hashlib.sha256(kept).hexdigest()))
    got = suffix_dedup.remove_repeats(docs, group_bytes=group, keep_text=True)
    assert as_rows(got, "doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256") == sorted(want, key=repr)
    assert all(hashlib.sha256(r["kept_text"]).hexdigest() == r["kept_sha256"] for r in got.collect())
    assert suffix_dedup.remove_repeats(none).count() == 0


def test_sketch_loses_no_repeated_gram(docs):
    from haloframe.llm import anchored

    want = Counter()
    rows = anchored.anchor_table(docs, substring_dedup.WINDOW).collect()
    for r in rows:
        want.update(r["grams"])
    need = {(r["doc_id"], r["th"]): {i for i, g in enumerate(r["grams"]) if want[g] > 1} for r in rows}
    for load, bits in ((32, 22), (1, 4)):  # a sketch so narrow that most counters are shared
        found = anchored.suspected_runs(anchored.anchor_table(docs, substring_dedup.WINDOW), load, bits).collect()
        got = {(r["doc_id_"], r["th_"]): set(r["runs"]) for r in found}
        assert all(runs <= got.get(key, set()) for key, runs in need.items())
    assert sum(map(len, need.values())) > 20


def test_a_text_above_a_megabyte(spark):
    rng = random.Random(8)
    long = " ".join("".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(180_000))
    passage = " ".join("".join(rng.choice("xyz") for _ in range(5)) for _ in range(90))
    texts = [f"{long} {passage}", f"{passage} tail", long[:700_000] + " " + passage + long[700_000:], "short one"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    words = [tuple(t.encode().split()) for t in texts]
    got = {r["doc_id"]: r["n_removed"] for r in substring_dedup.dedup_substrings(df).collect()}
    assert got == {i: sum(m) for i, m in enumerate(brute_windows(words, 35))}
    by_bytes = {r["doc_id"]: r["n_removed"] for r in suffix_dedup.remove_repeats(df).collect()}
    assert by_bytes[3] == 0 and by_bytes[1] >= len(passage) and by_bytes[0] > 1_200_000 and by_bytes[2] > 1_200_000
    classes = {r["doc_id"]: r["component_id"] for r in jj.jaccard_components(df).collect()}
    assert classes == {0: 0, 1: 1, 2: 0, 3: 3}
    assert packing.pack(df).count() > 1000 and qr.quality_rules(df).count() == 4 and ld.dedup_lines(df).count() == 4


def test_classes_are_kept_while_rounds_find_no_link(spark, monkeypatch):
    base = [f"w{i}" for i in range(300)]
    texts = [" ".join(f"x{d}" if i % 50 == d else w for i, w in enumerate(base)) for d in range(12)]
    df = spark.createDataFrame([(d, t) for d, t in enumerate(texts)], "doc_id long, text string")
    calls, rounds = [], []
    cc, tree = jj.connected_components, jj.tree_pairs
    monkeypatch.setattr(jj, "connected_components", lambda *a: calls.append(1) or cc(*a))
    monkeypatch.setattr(jj, "tree_pairs", lambda *a: rounds.append(1) or tree(*a))
    got = {r["doc_id"]: r["component_id"] for r in jj.jaccard_components(df).collect()}
    assert got == {d: d for d in range(12)}
    assert rounds and len(calls) == 2


def test_rounds_find_meeting_pages_once_and_join_classes_in_two_tables(spark, monkeypatch):
    base = [f"w{i}" for i in range(300)]
    groups = [(0, 150), (150, 300)]  # members change other words of the first or the second half, so most do not link
    texts = [" ".join(f"x{d}" if a <= i < b and i % 50 == d else w for i, w in enumerate(base)) for a, b in groups for d in range(12)]
    df = spark.createDataFrame([(d, t) for d, t in enumerate(texts)], "doc_id long, text string")
    rounds, tables = [], Counter()
    tree, joined = jj.tree_pairs, jj._merged
    monkeypatch.setattr(jj, "PAGE", 5)
    monkeypatch.setattr(jj, "FIRST_PARTNERS", 1)
    monkeypatch.setattr(jj, "MORE_PARTNERS", 2)
    monkeypatch.setattr(jj, "tree_pairs", lambda *a: rounds.append(1) or tree(*a))
    monkeypatch.setattr(jj, "_merged", lambda *a: tables.update(["merged"]) or joined(*a))
    for module in (jj, components):
        monkeypatch.setattr(module, "materialize", lambda df, label, f=module.materialize: tables.update([label]) or f(df, label))
    got = {r["doc_id"]: r["component_id"] for r in jj.jaccard_components(df).collect()}
    sets = [{tuple(w[i : i + 3]) for i in range(298)} for w in map(str.split, texts)]
    least = list(range(len(sets)))
    for _ in sets:
        least = [min(least[j] for j, t in enumerate(sets) if 100 * len(s & t) >= 90 * len(s | t)) for s in sets]
    assert got == dict(enumerate(least))
    assert len(rounds) > 1 and tables["boxes"] == tables["near"] == 1
    assert tables["classes"] == 2 * tables["merged"]
