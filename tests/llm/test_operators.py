"""The operators on small tables with odd rows, against brute force."""

import math
import re
import zlib
from collections import Counter

import numpy as np
from linrec import _tokenizer_assets
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from linrec.llm import decontam, langid, licenses, neardup, packing, quality, sharding, textops, tokenfile, tokens, topk, urlfilter
from linrec.llm.common import materialize
from linrec.llm.components import components

DOCS = "doc_id long, text string, lang string, extra string"
WORDS = [f"word{i}" for i in range(400)]


def sentence(rng, n):
    return " ".join(rng.choice(WORDS, n))


@pytest.fixture(scope="module")
def odd(spark):
    """Null, empty and very long texts, blanks, repeated rows, a repeated id, a null id, near and exact copies."""
    rng = np.random.default_rng(3)
    base = sentence(rng, 80)
    near = base.split()
    near[0] = "changed"
    rows = [(i, sentence(rng, int(rng.integers(3, 120))), "en", "x") for i in range(40)]
    rows += [(100, None, "en", None), (101, "", None, "y"), (102, " \t\n ", "fr", "y"), (103, "one two", "fr", "y"), (104, "one two", "fr", "y")]
    rows += [(105, base, "en", "z"), (106, " ".join(near), "en", "z"), (107, base.upper(), "en", "z"), (108, base, "en", "z"), (108, base, "en", "z")]
    rows += [(None, base, "en", "n"), (109, sentence(rng, 30_000), "en", "long"), (110, "x" * 600_000, "en", "long"), (111, "12345 !!! 678", "en", "d")]
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def test_word_hashes_follow_the_bytes():
    texts = ["a b  a", "", None, "Ab aB ab", "é é", "q" * 700_000 + " " + "q" * 700_000, "tail"]
    data, off = textops.buffer_of(pa.array(texts))
    at, h, first, last = textops.words(data, off, textops.NOT_SPACE)
    assert list(np.diff(at)) == [3, 0, 0, 3, 2, 2, 1]
    assert h[0] == h[2] != h[1] and len(set(h[3:6].tolist())) == 1 and h[6] == h[7] and h[8] == h[9] != h[0]
    assert bytes(data[first[-1] : last[-1]]) == b"tail"


def test_language_id(spark, odd, empty):
    german = ["der hund und die katze sind im haus", "wir gehen heute nicht in die schule"]
    english = ["the dog and the cat are in the house", "we do not go to the school today"]
    rows = [(i, t, "de" if t in german else "en", "") for i, t in enumerate((german + english) * 10)] + [(900, None, "en", ""), (901, "123", "de", ""), (902, "", None, "")]
    docs = spark.createDataFrame(rows, DOCS)
    got = {r["doc_id"]: r for r in langid.identify(docs).collect()}
    assert all(got[i]["lang_pred"] == lang for i, t, lang, _ in rows[:-3])
    assert all(got[i]["lang_pred"] == "und" and got[i]["score"] == 0 for i in (900, 901, 902))
    assert all(0 <= r["score"] <= 1 for r in got.values())
    assert got[3]["held_out"] == (zlib.crc32(b"3") % 4 == 2)
    assert langid.identify(empty).count() == 0
    assert langid.identify(odd.withColumn("lang", F.lit(None).cast("string"))).where("lang_pred <> 'und'").count() == 0
    assert langid.identify(odd).count() == odd.count()


def test_url_rules(spark):
    rules = spark.createDataFrame([("com", "/", "allow"), ("a.com", "/x", "block"), ("a.com", "/x", "allow"), (None, "/", "block"), ("b.a.com", "/", "allow")], "host string, path string, verdict string")
    urls = ["http://A.com/x1?q", "https://b.a.com/x", "nothing", None, "http://c.org/", "http://a.com", "http://a..com/"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r["page_id"]: (r["rule"], r["verdict"]) for r in urlfilter.judge(pages, rules).collect()}
    assert got == {0: ("a.com/x", "block"), 1: ("b.a.com/", "allow"), 2: (None, "allow"), 3: (None, "allow"), 4: (None, "allow"), 5: (None, "allow"), 6: ("com/", "allow")}
    assert urlfilter.judge(pages.limit(0), rules).count() == 0
    odd = spark.createDataFrame([(1, urls[0]), (1, urls[0]), (1, urls[4]), (None, urls[0]), (None, None)], "page_id long, url string")
    got = Counter((r["page_id"], r["rule"]) for r in urlfilter.judge(odd, rules).collect())
    assert got == {(1, "a.com/x"): 2, (1, None): 1, (None, "a.com/x"): 1, (None, None): 1}
    assert urlfilter.judge(pages, rules.limit(0), default="block").where("verdict = 'block'").count() == 7


def brute_copies(docs, items):
    split = lambda t: [w for w in re.split(r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").lower()) if w]
    bag = lambda w: Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else Counter([tuple(w)])
    out = set()
    for d, t in docs:
        w = split(t)
        for i, x in items:
            v = split(x)
            if not v or not w:
                continue
            b = bag(v)
            for s in range(max(0, len(w) - len(v)) + 1):
                a = bag(w[s : s + len(v)])
                k = sum((a & b).values())
                if 100 * k >= 80 * (sum(a.values()) + sum(b.values()) - k):
                    out.add((d, i))
                    break
    return out


def test_decontamination(spark):
    rng = np.random.default_rng(7)
    items = [(i, sentence(rng, int(rng.integers(15, 60)))) for i in range(12)] + [(50, "three short words"), (51, None), (52, "")]
    docs = [(i, sentence(rng, 150)) for i in range(20)]
    docs += [(100 + i, f"{sentence(rng, 30)}. {t.upper()}! {sentence(rng, 30)}") for i, t in items[:6]]
    docs += [(200 + i, f"{sentence(rng, 10)} other {' '.join(t.split()[1:])}") for i, t in items[:12]]
    docs += [(300, items[0][1]), (301, " ".join(items[1][1].split()[:-1])), (302, "so three short words it is"), (303, None), (304, ""), (300, items[0][1])]
    d = spark.createDataFrame(docs, "doc_id long, text string")
    b = spark.createDataFrame(items, "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontam.find_copies(d, b).collect()}
    assert got == brute_copies(docs, [i for i in items if i[1]])
    clean = decontam.decontaminate(d.withColumn("__row", F.lit(1)), b)
    assert {r["doc_id"] for r in clean.collect()} == {x for x, _ in docs} - {x for x, _ in got}
    assert decontam.find_copies(d, b.limit(0)).count() == 0
    assert decontam.find_copies(d.limit(0), b).count() == 0


def test_decontamination_of_swapped_parts(spark):
    """Copies whose two parts are swapped share all but a few shingles, none of them at its own place."""
    rng = np.random.default_rng(17)
    items = [(i, sentence(rng, n)) for i, n in enumerate((30, 40, 45, 50, 59, 80))]
    docs = []
    for i, t in items:
        w = t.split()
        for k in (8, 20, len(w) // 2):
            turned = " ".join(w[k:] + w[:k])
            docs += [(100 * i + k, f"{sentence(rng, 25)} {turned} {sentence(rng, 25)}"), (1000 + 100 * i + k, turned), (2000 + 100 * i + k, f"{turned} {sentence(rng, 9)} {turned}")]
    d = spark.createDataFrame(docs, "doc_id long, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontam.find_copies(d, spark.createDataFrame(items, "item_id long, text string")).collect()}
    assert got == brute_copies(docs, items) and len(got) > 20


def test_decontamination_moves_no_whole_documents(spark):
    """What is left to do once the windows are known reads these and not the documents' words, which took two shuffles as large as the input."""
    rng = np.random.default_rng(23)
    items = [(i, sentence(rng, 20)) for i in range(3)]
    docs = [(i, f"{sentence(rng, 30)} {t} {sentence(rng, 30)}") for i, t in items]
    got = decontam.find_copies(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    assert {(r["doc_id"], r["item_id"]) for r in got.collect()} == {(i, i) for i, _ in items}
    assert not [f for f in got.inputFiles() if "/suspects-" in f]


def test_decontamination_of_truncated_items(spark, monkeypatch):
    """A document that is an item without its longest words is a copy up to a fifth of the shingles, whether or not leads are literals."""
    for n, cut in ((14, 2), (24, 4), (59, 11), (14, 3)):
        rest = [f"w{i}" for i in range(n - cut)]
        item = " ".join(rest + [f"verylongword{i}" for i in range(cut)])
        docs, items = [(1, " ".join(rest)), (2, "nothing of it")], [(1, item)]
        d, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
        want = brute_copies(docs, items)
        assert len(want) == (cut != 3)
        for most in (20_000, 0):
            monkeypatch.setattr(decontam, "LITERALS", most)
            assert {(r["doc_id"], r["item_id"]) for r in decontam.find_copies(d, b).collect()} == want


def test_pieces_do_not_depend_on_slices(spark, monkeypatch):
    """Texts encoded a few at a time give the same pieces, ranks and digests as together."""
    rng = np.random.default_rng(29)
    docs = spark.createDataFrame([(i, sentence(rng, int(rng.integers(1, 90)))) for i in range(40)] + [(40, None), (41, sentence(rng, 900))], "doc_id long, text string").coalesce(1)

    def pieces():
        return sorted(map(tuple, packing.cut_pieces(docs, _tokenizer_assets.path("word_bpe_49k.json"), end_id=1, capacity=64, digests=True).collect()))

    assert packing.SLICE_BYTES <= 1 << 19
    want = pieces()
    monkeypatch.setattr(packing, "SLICE_BYTES", 300)
    assert pieces() == want and len(want) > 42


def test_license_scan(spark, odd, empty):
    docs = spark.createDataFrame(
        [(0, "Released under the MIT License."), (1, "mit\nlicense! GNU general, public license"), (2, None), (3, "licensed under cc by nc 4"), (3, "nothing"), (4, "Apache License Apache License")], "doc_id long, text string"
    )
    got = [(r["doc_id"], r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"], r["labels"]) for r in licenses.scan(docs).orderBy("doc_id", "n_words").collect()]
    assert got[0] == (0, 5, 1, 3, 3, "mit", "mit")
    assert got[1] == (1, 6, 2, 0, 2, "gpl,mit", "gpl,mit")
    assert got[2] == (2, 0, 0, None, None, "", "")
    assert got[3][:1] + got[3][5:] == (3, "", "")
    assert got[4] == (3, 6, 1, 2, 2, "cc-by", "cc-by,cc-by-nc")
    assert got[5] == (4, 4, 2, 0, 2, "apache", "apache")
    assert licenses.scan(odd).count() == odd.count()
    assert licenses.scan(empty).count() == 0


def test_wrapped_license_notices(spark):
    """Public notices over several lines, with comment signs and blank lines; words scattered over many lines are none."""
    mit = "Permission is hereby granted, free of charge, to any person obtaining a copy\nof this software and associated documentation files"
    bsd = "# Redistribution and use in source and binary forms, with or without\n# modification, are permitted provided that\n#\n# the following conditions are met:"
    lgpl = "x\n * This library is free software; you can redistribute it and/or\n * modify it under the terms of the GNU\n * Lesser General Public License"
    far = "\n".join(w + " and other words stand here now and here and there" for w in mit.split())
    docs = spark.createDataFrame(list(enumerate([mit, bsd, lgpl, far, mit.replace("\n", " "), "Released under\nthe MIT\nLicense."])), "doc_id long, text string")
    got = {r["doc_id"]: r for r in licenses.scan(docs).collect()}
    assert [got[i]["labels"] for i in (0, 1, 3, 4, 5)] == ["mit", "bsd", "", "mit", "mit"] and "lgpl" in got[2]["labels"]
    assert [[(m["line_no"], m["label"]) for m in got[i]["matches"]] for i in (0, 1, 4)] == [[(0, "mit")], [(0, "bsd")], [(0, "mit")]]
    assert got[1]["score"] == 1 and got[3]["score"] == 0


def test_licenses_are_told_apart(spark):
    """Kin licenses share most words of a short template; a long text without line breaks holds all of them somewhere."""
    long = " ".join(f"released {sentence(np.random.default_rng(i), 30)} under the mit of {w} license" for i, w in enumerate(WORDS[:20]))
    mit = "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"
    texts = {
        "Licensed under CC BY-NC 4.0.": "cc-by,cc-by-nc",
        "Licensed under CC BY-SA 4.0.": "cc-by,cc-by-sa",
        "Licensed under CC BY 4.0.": "cc-by",
        "Released under the Apache License": "apache",
        "Released under the BSD License": "",
        "Released under the terms of the MIT License": "mit",
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation": "lgpl",
        long: "",
        f"{long} {mit} {long}": "mit",
    }
    got = {r["doc_id"]: r["labels"] for r in licenses.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert [got[i] for i in range(len(texts))] == list(texts.values())


def test_top_k_is_exact(spark):
    rng = np.random.default_rng(11)
    x = rng.normal(size=(600, 8)).astype(np.float32)
    x[100:300] = x[100]  # a hot vector
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)] + [(1000, None), (1050, [float("nan")] * 8), (1100, [1.0, None] * 4), (1150, [1.0]), (None, [0.5] * 8)]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = {}
    for r in topk.top_k(v, F.col("vec_id") % 50 == 0, k=5, shard_rows=150).collect():
        got.setdefault(r["query_id"], {})[r["rank"]] = (r["score"], r["vec_id"])
    q = np.floor(256 * x.astype(np.float64)).astype(np.int64)
    for i in range(0, 600, 50):
        want = sorted(((-int(s), j) for j, s in enumerate(q @ q[i]) if j != i))[:5]
        assert [got[i][k] for k in range(1, 6)] == [(-s, j) for s, j in want]
    assert set(got) == set(range(0, 600, 50))
    assert topk.top_k(v.limit(0), F.col("vec_id") % 50 == 0).count() == 0
    # repeated candidates count each, repeated queries once; ties to the smaller id
    again = topk.top_k(v.where("vec_id < 300").union(v.where("vec_id < 300")), F.col("vec_id") == 100, k=4, shard_rows=100).orderBy("rank").collect()
    best = sorted(((-int(s), j) for j, s in enumerate(q[:300] @ q[100]) if j != 100))
    want = [x for x in best for _ in (0, 1)][:4]
    assert [(r["query_id"], r["rank"], -r["score"], r["vec_id"]) for r in again] == [(100, k + 1, *x) for k, x in enumerate(want)]


PATH = _tokenizer_assets.path("word_bpe_49k.json")


def library(text):
    return Tokenizer.from_file(PATH).encode(text or "", add_special_tokens=False).ids


def test_encoder_equals_the_library():
    enc = tokens.Encoder(PATH)
    texts = ["It's 12 o'clock, I'LL go", "İstanbul ΣΑΣ ﬁ e\u0301", "a\x1cb\x85c\u00a0d\u3000e", "x <|endoftext|> y", "", None, "naïve — “quoted”", "q" * 5000]
    got = [np.frombuffer(b, "<u4").tolist() for b in enc.encode(pa.array(texts))]
    assert got == [library(t) for t in texts]


def test_token_files_round_trip(spark, odd, empty):
    rows = sorted(tokenfile.token_digests(odd, PATH, 2).collect(), key=lambda r: r["start"])
    want = {(r["doc_id"], zlib.crc32(np.array([*library(r["text"]), 2], "<u4").tobytes())) for r in odd.collect()}
    assert {(r["doc_id"], r["ids_crc32"]) for r in rows} == want and len(rows) == odd.count()
    ids = [-1 if r["doc_id"] is None else r["doc_id"] for r in rows]
    assert ids == sorted(ids)
    n = [r["n_tokens"] for r in rows]
    assert [r["start"] for r in rows] == [sum(n[:i]) for i in range(len(n))]
    assert tokenfile.token_digests(empty, PATH, 2).count() == 0


def test_near_duplicates(spark, odd, empty):
    docs = [(r["doc_id"], r["text"]) for r in odd.collect()]
    sets = []
    for _, t in docs:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set())
    group = list(range(len(docs)))
    for i in range(len(docs)):
        for j in range(i):
            k = len(sets[i] & sets[j])
            if k and 100 * k >= 85 * len(sets[i] | sets[j]) or docs[i][0] == docs[j][0] is not None:
                a, b = group[i], group[j]
                group = [b if g == a else g for g in group]
    least = {g: min((docs[i][0] for i in range(len(docs)) if group[i] == g and docs[i][0] is not None), default=None) for g in set(group)}
    want = sorted((str(docs[i][0]), len(sets[i]), least[group[i]]) for i in range(len(docs)))
    got = neardup.near_duplicate_groups(odd, percent=85).collect()
    assert sorted((str(r["doc_id"]), r["n_shingles"], r["component_id"]) for r in got) == want
    kept = neardup.deduplicate(odd, percent=85)
    assert kept.columns == odd.columns
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted({least[g] for g in set(group)})
    assert neardup.near_duplicate_groups(empty).count() == 0 and neardup.deduplicate(empty).count() == 0


def test_large_components_are_cut_into_blocks(spark, monkeypatch):
    """With tiny blocks, a chain of near copies (each linked to the next alone) stays one component."""
    monkeypatch.setattr(neardup, "BLOCK_NODES", 4)
    rng = np.random.default_rng(2)
    words = list(rng.choice(WORDS, 100))
    rows = []
    for i in range(24):
        rows.append((i, " ".join(words)))
        words = words[3:] + list(rng.choice(WORDS, 3))
    got = neardup.near_duplicate_groups(spark.createDataFrame(rows, "doc_id long, text string"), percent=85).collect()
    assert {r["component_id"] for r in got} == {0}


def test_sketch_agreement_estimates_similarity():
    rng = np.random.default_rng(1)
    a = np.unique(rng.integers(0, 1 << 62, 1000).astype(np.uint64))
    b = np.unique(np.concatenate([a[:800], rng.integers(0, 1 << 62, 200).astype(np.uint64)]))
    s = neardup.sketch([a, b, a[:3]])
    assert abs((s[0] == s[1]).mean() - 800 / 1200) < 0.15
    assert (s != neardup._NONE).all()  # even three elements fill every coordinate


def test_components(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3), (7, 5), (9, 9), (3, 8), (20, 21), (21, 22), (22, 23), (23, 24)], "a long, b long")
    got = {r["node"]: r["component"] for r in components(edges).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 8: 1, 5: 5, 7: 5, 20: 20, 21: 20, 22: 20, 23: 20, 24: 20}
    assert components(edges.limit(0)).count() == 0


def optimum(lengths, capacity):
    best = [len(lengths)]

    def go(i, bins):
        if len(bins) >= best[0]:
            return
        if i == len(lengths):
            best[0] = len(bins)
            return
        for j in range(len(bins)):
            if bins[j] + lengths[i] <= capacity and bins[j] not in bins[:j]:
                bins[j] += lengths[i]
                go(i + 1, bins)
                bins[j] -= lengths[i]
        bins.append(lengths[i])
        go(i + 1, bins)
        bins.pop()

    go(0, [])
    return best[0]


def test_plan_uses_every_piece_and_few_sequences():
    rng = np.random.default_rng(4)
    for _ in range(60):
        lengths = sorted(rng.integers(1, 21, rng.integers(1, 12)).tolist(), reverse=True)
        counts = np.bincount(lengths, minlength=21)
        patterns = packing.plan(counts, 20)
        used = Counter()
        for need, times in patterns:
            assert times > 0 and sum(x * k for x, k in need.items()) <= 20
            used.update({x: k * times for x, k in need.items()})
        assert used == Counter(lengths)
        assert sum(t for _, t in patterns) <= optimum(lengths, 20) + 1


def test_reduction_never_costs_a_sequence():
    """Where the reduction alone settles an instance, the packing is optimal."""
    rng = np.random.default_rng(8)
    for _ in range(150):
        lengths = rng.integers(3, 21, rng.integers(1, 9)).tolist()
        counts = np.bincount(lengths, minlength=21)
        stock, fixed = packing.Histogram(counts), 0
        for j in sorted(set(lengths), reverse=True):
            while stock.n[j] and (chosen := packing._dominating(stock, j, 20)):
                for x in chosen:
                    stock.n[x] -= 1
                fixed += 1
        rest = [x for x in range(21) for _ in range(stock.n[x])]
        assert fixed + (optimum(sorted(rest, reverse=True), 20) if rest else 0) == optimum(sorted(lengths, reverse=True), 20)


def test_packing(spark, odd, empty):
    pieces = materialize(packing.cut_pieces(odd, PATH, 1, 64), "t")
    got = packing.pack(pieces, 64).collect()
    texts = {}
    for r in odd.collect():
        texts.setdefault(r["doc_id"], [*library(r["text"]), 1])
    assert len(got) == pieces.count()
    for r in got:
        assert r["ids"] == texts[r["doc_id"]][r["start"] : r["start"] + r["length"]] and r["start"] == 64 * r["piece"]
    by = {}
    for r in got:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for spans in by.values():
        at = 0
        for o, n in sorted(spans):
            assert o == at
            at += n
        assert at <= 64
    assert packing.pack(materialize(packing.cut_pieces(empty, PATH, 1), "t")).count() == 0


def test_quality(spark, odd, empty):
    rng = np.random.default_rng(9)
    good = [(i, sentence(rng, 60), "en", "") for i in range(150)]
    bad = [(1000 + i, " ".join(w + "%%%" for w in rng.choice(WORDS, 60)), "en", "") for i in range(40)]
    docs = spark.createDataFrame(good + bad + [(5000, None, "en", ""), (5001, "", "en", "")], DOCS)
    labels = spark.createDataFrame([(i, 1) for i in range(0, 150, 2)] + [(1000 + i, 0) for i in range(0, 40, 2)] + [(None, 1), (3, None), (777_777, 1)], "doc_id long, quality int")
    rows = quality.resample(docs, labels).collect()
    got = {r["doc_id"]: r["selected"] for r in rows}
    share = 75 / 95
    assert sum(got.values()) == math.ceil((share + 3 * math.sqrt(share * (1 - share) / 95)) * 192)
    assert all(got[i] for i in range(150)) and sum(got[1000 + i] for i in range(40)) < 25 and got[5000] and got[5001]
    # weights and models by plain counting
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    grams = {i: quality.features(pa.array([t], pa.string()), quality.BUCKETS)[1].tolist() for i, t in texts.items()}
    for i, t in texts.items():
        w = re.findall(r"[0-9A-Za-z]+|[!-/:-@\[-`{-~]+", t or "")
        assert len(grams[i]) == max(0, 2 * len(w) - 1)
    raw, target = Counter(g for x in grams.values() for g in x), Counter(g for i in range(0, 150, 2) for g in grams[i])
    n_raw, n_target = sum(raw.values()) + quality.BUCKETS, sum(target.values()) + quality.BUCKETS
    for r in rows:
        want = sum(math.log((target[g] + 1) / n_target) - math.log((raw[g] + 1) / n_raw) for g in grams[r["doc_id"]])
        assert abs(r["log_weight"] - want) < 1e-4
    keys = sorted((r["gumbel_key"] for r in rows), reverse=True)
    assert all(r["selected"] == (r["gumbel_key"] >= keys[sum(got.values()) - 1]) for r in rows)
    kept = quality.keep_drawn(docs, labels)
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(i for i, s in got.items() if s) and kept.columns == docs.columns
    assert quality.resample(docs, labels, k=7).where("selected").count() == 7
    assert quality.resample(odd, labels.limit(0)).where("selected").count() == odd.count()
    twice = quality.resample(docs.union(docs), labels, k=7).where("selected")
    assert twice.count() in (7, 8) and twice.select("doc_id").distinct().count() == 4  # repeated rows tie at the cut
    assert quality.resample(empty, labels).count() == 0 and quality.keep_drawn(empty, labels).count() == 0


def test_draws_follow_the_weights(spark):
    """Of two documents the heavier is drawn first as often as its share of their weight says; over many seeds and ids."""
    pairs = spark.range(4000).select(F.col("id").alias("a"), (F.col("id") + 10_000).alias("b"))
    for seed, odds in ((1, 1.0), (2, 3.0), (3, 9.0)):
        won = pairs.where(quality.gumbel("a", seed) + math.log(odds) > quality.gumbel("b", seed)).count()
        assert abs(won / 4000 - odds / (1 + odds)) < 0.03
    noise = np.array([r[0] for r in pairs.select(quality.gumbel("a", 5)).collect()])
    assert abs(noise.mean() - 0.5772) < 0.08 and abs(noise.std() - 1.2825) < 0.08


def test_kth_largest(spark):
    rng = np.random.default_rng(6)
    x = np.round(rng.normal(size=5000), 2)
    keys = spark.createDataFrame([(float(v),) for v in x], "key double")
    for k in (1, 17, 2500, 5000, 9999):
        assert quality.kth_largest(keys, k, enough=50) == sorted(x, reverse=True)[min(k, 5000) - 1]
    assert quality.kth_largest(keys, 0) is None


def test_sharding(spark, odd, empty):
    got = sharding.shard_documents(odd, shards=7).collect()
    assert Counter(r["doc_id"] for r in got) == Counter(r["doc_id"] for r in odd.collect())
    sizes = Counter(r["shard"] for r in got)
    assert max(sizes.values()) - min(sizes.values()) <= 1 and len(sizes) == 7
    for s, n in sizes.items():
        assert sorted(r["slot"] for r in got if r["shard"] == s) == list(range(n))
    assert all(r["size"] == len((r["text"] or "").encode()) + 16 for r in got)
    again = sharding.shard_documents(odd, shards=7).collect()
    assert sorted((str(r["doc_id"]), r["shard"], r["slot"]) for r in got) == sorted((str(r["doc_id"]), r["shard"], r["slot"]) for r in again)
    assert sharding.shard_documents(empty).count() == 0
    few = sharding.shard_documents(odd.limit(3), shards=40).collect()
    assert sorted((r["shard"], r["slot"]) for r in few) == [(0, 0), (1, 0), (2, 0)]


def thue_morse(n):
    out = "a"
    while len(out) < n:
        out += out.translate(str.maketrans("ab", "ba"))
    return out


def test_words_of_balanced_letters_are_told_apart(spark):
    """Words whose polynomial hashes agree modulo a power of two, whatever the base."""
    enc = tokens.Encoder(PATH)
    for n in (1024, 2048, 65_536):
        a = thue_morse(n)
        b = a.translate(str.maketrans("ab", "ba"))
        assert [np.frombuffer(x, "<u4").tolist() for x in enc.encode(pa.array([a, b, f"x {a} {b} y"]))] == [library(a), library(b), library(f"x {a} {b} y")]
        docs = spark.createDataFrame([(1, a), (2, b)], "doc_id long, text string")
        if n == 2048:
            assert {r["component_id"] for r in neardup.near_duplicate_groups(docs, percent=85).collect()} == {1, 2}
        sets = neardup.shingle_sets(pa.array([a, b]))
        assert sets[0][0] != sets[1][0]


def test_encoder_when_hashes_collide(monkeypatch):
    """With only fifty different hashes every id is still the library's."""
    whole = textops.word_hashes
    monkeypatch.setattr(textops, "word_hashes", lambda low, first, last: whole(low, first, last) % np.uint64(50))
    rng = np.random.default_rng(21)
    texts = [sentence(rng, 60) for _ in range(20)]
    assert [np.frombuffer(b, "<u4").tolist() for b in tokens.Encoder(PATH).encode(pa.array(texts))] == [library(t) for t in texts]


def test_language_scores_by_hand():
    """Counts, probabilities and posteriors in plain Python."""
    rng = np.random.default_rng(5)
    train = [(sentence(rng, 12), "en") for _ in range(6)] + [(sentence(rng, 12).replace("w", "v").replace("o", "ö"), "de") for _ in range(9)]
    size, mask = 64, (1 << 64) - 1

    def mixed(h):
        for shift, times in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
            h = (h ^ (h >> shift)) * times & mask
        return h ^ (h >> 31)

    def grams(text):
        c = [ord(x) if x.isalpha() else 32 for x in text.lower()] + [32, 32]
        for n in range(1, 4):
            for i in range(len(text)):
                if c[i] == 32 and (n == 1 or c[i + 1] == 32):
                    continue
                h = 0
                for k in range(n):
                    h = (h * 0x100000001B3 + c[i + k] + 7 * k + 1) & mask
                yield mixed(h) % size

    counts = {x: Counter() for x in ("de", "en")}
    for t, x in train:
        counts[x].update(grams(t))
    logp = np.zeros((size + 1, 2))
    for j, x in enumerate(("de", "en")):
        total = sum(counts[x].values()) + 0.5 * size
        logp[:size, j] = [math.log((counts[x][b] + 0.5) / total) for b in range(size)]
    model = langid.LanguageModel(["de", "en"], np.asfortranarray(logp), np.log(np.array([9, 6]) / 15), size)
    sums = {}
    for x in ("de", "en"):
        part = next(langid._counting(size)(iter([pa.record_batch({"text": pa.array([t for t, y in train if y == x]), "lang": pa.array([x] * sum(y == x for _, y in train))})])))
        sums[x] = {b: n for b, n in zip(part.column("bucket").to_pylist(), part.column("n").to_pylist()) if b >= 0}
        assert sums[x] == dict(counts[x])
    names, score = langid.score_texts([t for t, _ in train], model)
    for (t, _), name, p in zip(train, names, score):
        log = [model.prior[j] + sum(logp[b, j] for b in grams(t)) for j in range(2)]
        assert name == ("de", "en")[int(np.argmax(log))] and abs(p - 1 / sum(math.exp(v - max(log)) for v in log)) < 1e-9


def test_lookups_skip_stripes_and_rows(spark, tmp_path):
    """Statistics, row index and Bloom filter: a lookup of one id decodes one row group, one of an id that is not there none."""
    docs = spark.range(0, 60_000, 2).select(F.col("id").alias("doc_id"), F.concat(F.lit("word "), F.col("id").cast("string")).alias("text"))
    path = f"file://{tmp_path}/tokens"
    tokenfile.write_token_files(docs, PATH, 2, path)
    want = {r["doc_id"]: (r["start"], r["n_tokens"]) for r in tokenfile.read_token_files(spark, path).select("doc_id", "start", "n_tokens").collect()}

    def scanned(value):
        rows = spark.read.schema(tokenfile._SCHEMA).orc(f"{path}/ids").where(F.col("doc_id") == value)
        found = rows.collect()
        plan = rows._jdf.queryExecution().executedPlan()
        plan = plan.executedPlan() if "Adaptive" in plan.getClass().getSimpleName() else plan
        return len(found), plan.collectLeaves().apply(0).metrics().get("numOutputRows").get().value()

    n, read = scanned(31_000)
    assert n == 1 and read <= 1000
    n, read = scanned(31_001)
    assert n == 0 and read <= 1000  # a row group or two may pass a Bloom filter by chance
    got = tokenfile.read_token_files(spark, path, [4, 31_000, 31_001]).collect()
    assert sorted((r["doc_id"], r["start"], r["n_tokens"]) for r in got) == [(i, *want[i]) for i in (4, 31_000)]
    assert all(r["ids"] == [*library(f"word {r['doc_id']}"), 2] for r in got)
    import pyarrow.orc as orc

    files = [orc.ORCFile(str(f)) for f in tmp_path.glob("tokens/ids/*.orc")]
    assert sum(f.nrows for f in files) == 30_000 and all(f.row_index_stride == 1000 for f in files)


def test_shuffle_by_hand(spark, tmp_path):
    """One bucket: the permutation is numpy's; many buckets: a permutation that the seed fixes; shards are written by several tasks each."""
    rows = [(i, f"text {i}" * (i % 7), "own") for i in range(500)] + [(7, None, "own"), (7, None, "own")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, position string").coalesce(1)
    one = sharding.shuffle(docs, 1000).collect()
    order = np.random.Generator(np.random.PCG64([sharding.SEED, 0])).permutation(len(rows))
    assert [tuple(r)[:3] for r in sorted(one, key=lambda r: r["position_"])] == [rows[k] for k in order]
    many = sharding.shuffle(docs, 1000, bucket_bytes=50)
    assert sorted(r["position_"] for r in many.collect()) == list(range(len(rows)))
    assert Counter(tuple(r)[:3] for r in many.collect()) == Counter(rows)
    dealt = sharding.shard_documents(docs, shards=3).select("*", sharding.text_crc32().alias("crc"))
    assert all(r["crc"] == zlib.crc32((r["text"] or "").encode()) for r in dealt.collect())
    sharding.write_shards(dealt, f"file://{tmp_path}/shards", file_rows=40)
    for s in range(3):
        files = sorted((tmp_path / "shards" / f"shard={s}").glob("*.parquet"))
        slots = [x for f in files for x in pq.read_table(f)["slot"].to_pylist()]
        assert len(files) == 5 and slots == list(range(len(slots)))
    sharding.write_shards(dealt.limit(0), f"file://{tmp_path}/none")


def test_copies_at_the_threshold(spark):
    """A thousand items, each with a document that holds just enough of it: cut at its ends, or with words changed near them."""
    rng = np.random.default_rng(31)
    items, docs = [], []
    for i in range(1000):
        n = int(rng.integers(5, 70))
        w = [f"x{v}" for v in rng.integers(0, 10**9, n)]
        items.append((i, " ".join(w)))
        m = max(1, n - 4)
        if i % 2 == 0:  # a document shorter than the item: missing shingles cost the item's side alone
            lose = m // 5
            a = int(rng.integers(0, lose + 1))
            part = w[a : n - (lose - a)]
            docs.append((i, " ".join(part)))
        else:  # words outside changed: each lost shingle costs both sides
            lose = m // 9
            a = int(rng.integers(0, lose + 1))
            part = [f"y{i}"] * a + w[a : n - (lose - a)] + [f"z{i}"] * (lose - a)
            docs.append((i, " ".join(["left"] * 30 + part + ["right"] * 30)))
    d = spark.createDataFrame(docs, "doc_id long, text string")
    b = spark.createDataFrame(items, "item_id long, text string")
    want = {(i, i) for i in range(1000) if brute_copies([docs[i]], [items[i]])}
    got = {(r["doc_id"], r["item_id"]) for r in decontam.find_copies(d, b).collect()}
    recall = len(got & want) / len(want)
    print(f"recall at the threshold: {recall:.4f} of {len(want)}")
    assert got <= want and len(want) > 950 and recall >= 0.99


def test_a_long_document_and_repeated_words(spark):
    """10**5 words, most of them one word, with a copy at the end."""
    rng = np.random.default_rng(13)
    items = [(1, sentence(rng, 40)), (2, "so so so so so so so so so so far so good"), (3, "again " * 50)]
    docs = [(1, "so " * 100_000 + items[0][1]), (2, "well " + items[1][1] + " well"), (3, sentence(rng, 2000)), (4, "again " * 300)]
    d, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    assert {(r["doc_id"], r["item_id"]) for r in decontam.find_copies(d, b).collect()} == {(1, 1), (2, 2), (4, 3)}


CLASHING = ["score", "key", "digest", "shard", "slot", "position", "label", "node", "component", "row", "words", "start", "gumbel_key", "n_grams"]
CLASHING += ["__lang", "__lang_score", "__log_weight", "__n_grams", "__bucket", "__slot", "__digest", "__copy", "__id", "__hash", "__tie", "__row", "__start", "a.b"]


@pytest.fixture(scope="module")
def clashing(spark):
    """Columns with names that operators use themselves, null ids, repeated rows and a text of a million characters."""
    rng = np.random.default_rng(41)
    texts = [sentence(rng, 40) for _ in range(8)] + [None, "", "x" * 1_000_000, "a b " * 250_000]
    rows = [(None if i == 3 else i, t, "en", *(f"{c}{i}" for c in CLASHING)) for i, t in enumerate(texts)]
    rows += [rows[0], (20, texts[1], "en", *(f"{c}20" for c in CLASHING)), (None, texts[2], "en", *(f"{c}n" for c in CLASHING))]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, " + ", ".join(f"`{c}` string" for c in CLASHING)), rows


def _stage(name):
    import corpus_pipeline

    return dict(corpus_pipeline.STAGES)[name]


@pytest.mark.parametrize("name", ["language_id", "quality_classifier", "near_dedup", "decontamination", "best_fit_packing", "shuffle", "scan", "token_files", "groups"])
def test_clashing_names(spark, sf_dir, clashing, name):
    docs, rows = clashing
    for part in (docs, docs.limit(0)):
        if name == "shuffle":
            got = sharding.shuffle(part, 10_000)
            assert got.columns == [*docs.columns, "position_"]
            got = got.drop("position_")
        elif name == "scan":
            assert licenses.scan(part).count() == part.count()
            continue
        elif name == "token_files":
            assert tokenfile.token_digests(part, PATH, 2).count() == part.count()
            continue
        elif name == "groups":
            assert neardup.near_duplicate_groups(part).count() == part.count()
            continue
        elif name == "best_fit_packing":
            got = _stage(name)(spark, part, sf_dir)
            assert {r["doc_id"] for r in got.collect()} == ({r[0] for r in rows} if part is docs else set())
            continue
        else:
            got = _stage(name)(spark, part, sf_dir)
        assert got.columns == docs.columns
        have = Counter(tuple(r) for r in got.collect())
        assert have <= Counter(rows) if part is docs else not have
        if part is docs and name in ("shuffle", "decontamination"):
            assert have == Counter(rows)
        if part is docs and name == "near_dedup":
            assert sorted(str(r[0]) for r in have) == sorted(["0", "1", "2", "4", "5", "6", "7", "8", "9", "10", "11", "None"])
