"""Each operator against a plain version on small tables, with nulls, empty and long texts, ties, repeated rows and clashing columns."""

import hashlib
import math
import os
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from dirtyspj.llm import decontamination, license_scan, line_dedup, lm_scoring, mixing, near_dedup, quality_rules, textkernel as tk, token_output, toxicity, url_filters
from dirtyspj.llm.queries import tokenizer_path
from dirtyspj.llm.shared import held_out, id_filter, maybe_in

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
SPACED = re.compile(r"[^\x20\x09-\x0D]+")


def words(text):
    return WORD.findall((text or "").translate(LOWER))


ODD = ["", None, " ", "\n\n", "ÀÉ é\u00a0x\u2003y", "İstanbul STRASSE ß", "a\tb\x0bc\x0cd\re", "😀 emoji 😀", "x" * 5000, "one", "one two three four", "word " * 400, "don't stop — it's 3,5 × 2"]


@pytest.fixture(scope="module")
def texts(spark, sf_dir):
    given = [r["text"] for r in spark.read.parquet(f"{sf_dir}/documents.parquet").orderBy("doc_id").select("text").limit(120).collect()]
    return [*given, *ODD, given[0], given[0], given[1] + " tail", (given[2] + "\n") * 30]


@pytest.fixture(scope="module")
def docs(spark, texts):
    rows = [(k, t, "en" if k % 3 else None, f"s{k % 4}", len(t or ""), k, k, "clash") for k, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, id int, kept int, `a.b` string").repartition(5).cache()


def by_id(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}


def test_kernel_words_and_lines(texts):
    import pyarrow as pa

    got, lines = [], []
    for lo, hi, data, off in tk.chunks(pa.array(texts), 4000):
        s, e, first = tk.runs(data, off, tk.ALNUM)
        raw = data.tobytes()
        got += [[raw[a:b].decode().translate(LOWER) for a, b in zip(s[x:y], e[x:y])] for x, y in zip(first, first[1:])]
        s, e, first = tk.lines(data, off)
        lines += [[raw[a:b].decode() for a, b in zip(s[x:y], e[x:y])] for x, y in zip(first, first[1:])]
    assert got == [words(t) for t in texts] and lines == [(t or "").split("\n") for t in texts]


def test_kernel_handles_slices():
    import pyarrow as pa

    arr = pa.array(["skip", "a b", None, "c"]).slice(1)
    assert [(lo, hi, bytes(d), o.tolist()) for lo, hi, d, o in tk.chunks(arr)] == [(0, 3, b"a bc", [0, 3, 3, 4])]
    assert list(tk.chunks(pa.array([], pa.string()))) == []
    assert int(tk.span_hashes(tk.prefix_sums(np.frombuffer(b"xxAb", np.uint8)), np.array([2]), np.array([4]))[0]) == tk.hash_text("ab")


# -- 1 --

@pytest.mark.parametrize("glob,yes,no", [("a*c", ["ac", "abbc"], ["a/c", "acd"]), ("a**c", ["a/x/c"], ["a/x"]), ("?.x/**", ["a.x/", "b.x/1/2"], ["ab.x/", ".x/", "/.x/"]), ("**", ["", "abc"], []), ("*.org/**", ["a.org/x", "a.b.org/"], ["org/x", "x/a.org/"]), ("é?", ["éa"], ["é"])])
def test_globs(glob, yes, no):
    automaton = url_filters.Automaton(["zzz" * 30, glob])
    every = [*yes, *no]
    data = np.frombuffer("".join(every).encode(), np.uint8)
    off = np.concatenate([[0], np.cumsum([len(x.encode()) for x in every])])
    assert automaton.match(data, off)[:, 1].tolist() == [True] * len(yes) + [False] * len(no)


def test_urls(spark):
    urls = ["http://A.ORG/x?q", "https://example.org/es/1", "x://b.example.org/es/", "http://example.org/en/12", "http://example.org", "http://example.org?x/", "http://notexample.org/es/", "http://fr.com/fr/", "http://com/de/x", "no scheme", "", None, "://", "http://spam-farm.net/a", "ftp://u@h.com:80/fr/#y", "http://É.org/é", "http://x.net/a://b.org/"]
    pages = spark.createDataFrame([(k, u, 1) for k, u in enumerate(urls)] + [(None, "http://a.org/", 1)], "page_id int, url string, host int")
    rules = {"org/": "allow", "example.org/es/": "block", "example.org/en/1": "block", "com/fr/": "allow", "com/de/": "block"}
    for r in url_filters.judge(pages).collect():
        url = urls[r["page_id"]] if r["page_id"] is not None else "http://a.org/"
        rest = url.split("://", 1)[1] if url and "://" in url else ""
        host = re.match(r"[^/?#]*", rest)[0]
        path = re.match(r"[^?#]*", rest[len(host) :])[0]
        host = host.translate(LOWER)
        fits = [n for n in rules if ("." + host).endswith("." + n.split("/")[0]) and path.startswith("/" + n.split("/", 1)[1])]
        best = max(fits, key=len, default=None)
        assert (r["host"], r["path"], r["rule"]) == (host, path, best), url
        assert r["verdict"] == (rules[best] if best else "block" if "spam-farm" in host else "allow")
    odd = {"http://me:pw@CART.Example.net:8080//a/./%2E/%7eb/logIN": "block", "http://x.net./shop//cart": "block", "http://x.net/a/login/b": "allow", "http://x.net/pic.JPG?x=1": "block", "http://x.net/jpg": "allow", "http://tracker.x.net/": "block", "http://x.net/calendar/2024-01-02": "block", "http://x.net/calendar/2024": "allow"}
    got = url_filters.judge(spark.createDataFrame(list(enumerate(odd)), "page_id int, url string"))
    assert {list(odd)[r["page_id"]]: r["verdict"] for r in got.collect()} == odd
    folded = spark.createDataFrame([("u@h.com.:80", "//a/././%2E/%7eB/.")], "h string, p string").select(url_filters.canonical(F.col("h"), F.col("p"))).first()[0]
    assert folded == "h.com/a/~b/"
    assert url_filters.judge(pages.limit(0)).count() == 0


# -- 2 --

def test_licenses(spark, docs, texts):
    more = ["Licensed under the Apache License, Version 2.0.", "GNU General Public License, version 3. gnu general public license", "under CC BY-NC 4.0 or cc by", "SPDX-License-Identifier: MIT", "the MIT licence", "mit der license", "Mozilla Public License 2.0 and MIT License", "all rights reserved " * 500]
    df = docs.select("doc_id", "text").union(spark.createDataFrame([(1000 + k, t) for k, t in enumerate(more)], "doc_id long, text string"))
    phrases = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
    whole = dict(enumerate(texts)) | {1000 + k: t for k, t in enumerate(more)}
    got = by_id(license_scan.scan(df))
    for k, t in whole.items():
        w = words(t)
        hits = [(i, label) for phrase, label in phrases.items() for i in range(len(w)) if w[i : i + len(phrase.split())] == phrase.split()]
        r = got[k]
        assert (r["n_words"], r["n_base"]) == (len(w), len(hits)), k
        assert (r["first_word"], r["last_word"]) == ((min(hits)[0], max(hits)[0]) if hits else (None, None))
        assert r["base_labels"] == ",".join(sorted({x for _, x in hits})) and {*r["base_labels"].split(",")} <= {*r["labels"].split(","), ""}
        assert 0 <= r["score"] <= 1
    labels = lambda k: set(got[1000 + k]["labels"].split(","))
    assert "apache-2.0" in labels(0) and "gpl-3.0" in labels(1) and "cc-by-nc-4.0" in labels(2) and labels(3) == {"mit"} and "mit" in labels(4) and "mpl-2.0" in labels(6)
    assert "cc-by-4.0" not in labels(2)


def scanned(scanner, text):
    data = np.frombuffer(text if isinstance(text, bytes) else text.encode(), np.uint8)
    return next(scanner.scan(data, np.array([0, len(data)])))


def test_suppression_and_rule_count():
    rules = license_scan.signatures()
    assert len(rules) > 250 and len({r.pattern for r in rules}) > 250
    scanner = license_scan.Scanner([license_scan.Signature("inner", "b c", 1, 0.5), license_scan.Signature("outer", "a b c d", 2, 0.5), license_scan.Signature("same", "a b c", 2, 0.5), license_scan.Signature("gated", "a zz", 0, 1.0)])
    row = scanned(scanner, "A (b)  c,d")
    assert [(s, e, r.label) for s, e, r in row[7]] == [(3, 8, "inner"), (0, 10, "outer")]  # "same" lies within "outer"


def test_every_way_to_match_a_rule_passes_its_gate():
    for rule in license_scan.signatures():
        scanner = license_scan.Scanner([rule])
        for way in license_scan.ways(rule.pattern.encode()):
            row = scanned(scanner, b"Some text: " + way.upper().replace(b" ", b",\n ") + b". More")
            assert rule.label in row[5].split(","), (rule, way)


@pytest.mark.parametrize("text,labels", [
    ("released under GPLv3", "gpl-3.0"), ("Released under the GPLv3.", "gpl-3.0"), ("Creative Commons Attribution-ShareAlike 4.0", "cc-by-sa-4.0"), ("creative commons attribution-noncommercial", "cc-by-nc"),
    ("creative commons attribution-noderivatives", "cc-by-nd"), ("Creative Commons Zero dedication", "cc0"), ("public domain dedication", "cc0"), ("under the Expat License", "mit"), ("X Consortium License", "x11"),
    ("released into the public domain by its authors", "unlicense,public-domain"), ("see http://a.org/license/isc", "isc"), ("licenced under the zlib licence", "zlib,unspecified-license"), ("Mozilla\n  Public License,\tversion 2.0", "mpl-2.0"),
    ("Apache License\nVersion 2.0", "apache,apache-2.0"), ("apache2.0", "apache-2.0"), ("\u00a9 2020", "copyright"), ("\u00a92020 Foo", "copyright"), ("Copyright (c) 2019 A", "copyright"), ("the plan for the apache helicopter", ""), ("mit der Lizenz", ""),
    ("Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\")", "mit"),
    ("Redistribution and use in source and binary forms, with or without modification, are permitted provided", "bsd"), ("GPL 2.1", ""), ("LGPL 2.1 or later", "lgpl-2.1"), ("the new BSD license", "bsd"), ("https://creativecommons.org/licenses/by-nc/4.0/", "cc-by-nc-4.0"),
])
def test_license_texts(text, labels):
    row = scanned(license_scan.Scanner(license_scan.signatures()), text)
    assert set(row[5].split(",")) - {"public-domain"} == set(labels.split(",")) - {"public-domain"}


# -- 3 --

def plain_model(tokens, out, head):
    """The same model in dictionaries, with exact counts but for their rounding to levels."""
    counts, pairs = Counter(), Counter()
    for k, t in tokens.items():
        if k not in out:
            counts.update([*t, "\n"])
            pairs.update(zip([None, *t], [*t, "\n"], strict=True))
    n, v, texts = sum(counts.values()), len(counts), sum(k not in out for k in tokens)
    values = lm_scoring.level_values()
    rounded = lambda c: values[lm_scoring.levels(np.array([c]))[0]] if c else 0.0
    sizes = Counter(math.frexp(c)[1] for c in counts.values())
    least = min((k for k in sizes if sum(x for j, x in sizes.items() if j >= k) <= head), default=99)
    times = lambda h: texts if h is None else counts[h] if math.frexp(counts[h])[1] >= least else rounded(counts[h])
    klass = lambda h: math.frexp(texts)[1] if h is None else math.frexp(counts[h])[1] if math.frexp(counts[h])[1] >= least else 0
    some = [sum(c == k for c in pairs.values()) for k in (1, 2, 3, 4)]
    y = some[0] / (some[0] + 2 * some[1])
    d = [0.0, *(min(max(c - (c + 1) * y * some[c] / some[c - 1], 0.3 * c), 0.999 * c) for c in (1, 2, 3))]
    lost, mass = Counter(), Counter()
    for (h, _), c in pairs.items():
        lost[klass(h)] += d[min(c, 3)]
        mass[klass(h)] += c

    def score(t):
        total = 0.0
        for h, w in zip([None, *t], [*t, "\n"], strict=True):
            pair = rounded(pairs[h, w])
            k = max(times(h), 1.0)
            pair = min(pair, k)
            spare = min(1.0, max(1e-3, lost[klass(h)] / mass[klass(h)])) if mass[klass(h)] else 1.0
            total += math.log10(min(1.0, max(pair - d[min(int(pair), 3)], 0.0) / k + spare * (max(times(w), 0) + 0.5) / (n + 0.5 * (v + 1))))
        return total

    return counts, n, v, score


@pytest.mark.parametrize("head,broadcast_bits", [(1 << 20, lm_scoring.BROADCAST_BITS), (50, lm_scoring.BROADCAST_BITS), (50, 0), (1 << 20, 0)])
def test_language_model(spark, docs, texts, head, broadcast_bits):
    got = by_id(lm_scoring.score(docs, head_words=head, broadcast_bits=broadcast_bits, run_keys=3000))
    tokens = {k: [x.translate(LOWER) for x in SPACED.findall(t or "")] for k, t in enumerate(texts)}
    out = {k for k in tokens if zlib.crc32(str(k).encode()) % 5 == 1}
    counts, n, v, plain = plain_model(tokens, out, head)
    gain, apart, every = 0, 0.0, 0
    for k, t in tokens.items():
        r, want = got[k], plain(t)
        assert (r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"]) == (k in out, len(t) + 1, sum(counts[x] > 0 for x in [*t, "\n"]), n)
        assert r["base_score"] == pytest.approx(sum(math.log10((counts[x] + 0.5) / (n + 0.5 * (v + 1))) for x in [*t, "\n"]))
        assert r["score"] < 0
        apart, every = apart + abs(r["score"] - want), every + len(t) + 1
        gain += (r["score"] - r["base_score"]) * (k not in out)
    assert apart / every < 0.05  # wrong answers of the filter are all that parts them
    assert gain > 0 and len(got) == len(texts)


def test_both_ways_to_probe_agree(spark, docs):
    plain = lambda **o: sorted(map(tuple, lm_scoring.score(docs, head_words=200, **o).select("doc_id", "n_known", "base_score", "score").collect()))
    for a, b in zip(plain(), plain(broadcast_bits=0, run_keys=500), strict=True):
        assert a[:2] == b[:2] and a[2:] == pytest.approx(b[2:], abs=1e-6)
    empty = docs.limit(0)
    assert lm_scoring.score(empty).count() == lm_scoring.score(empty, broadcast_bits=-1).count() == 0


def test_filter_holds_counts(spark):
    rows = [("a b " * 6,), ("c d",), ("c d",), ("e f",)]
    model, segments, words, _ = lm_scoring.learn(spark.createDataFrame(rows, "text string"))
    assert {r["n"] for r in words.collect()} == {6, 2, 1, 4}
    held = lm_scoring.gathered(segments, model)
    h = lambda x: np.array([tk.hash_text(x)], np.uint64)
    pair = lambda x, y: lm_scoring.level_values()[held.levels(lm_scoring.pair_keys(h(x), h(y), np.frexp(model.words.count(h(x))[0].astype(float))[1]))[0]]
    assert pair("a", "b") == pytest.approx(6.0, abs=1.5) and pair("c", "d") == 2.0 and pair("e", "f") == 1.0 and pair("a", "d") == 0.0
    assert lm_scoring.levels(np.array([1, 2, 3, 4, 5, 6])).tolist() == [1, 2, 3, 4, 4, 5]


def test_filter_errors_do_not_grow_and_probing_ends():
    rng = np.random.default_rng(3)
    for n in (1_000, 300_000):
        keys = rng.integers(0, 1 << 63, n, dtype=np.uint64)
        levels = rng.geometric(0.7, n)
        words = lm_scoring.Filter.filled(keys, levels)
        held = lm_scoring.Filter(np.append(words, np.uint64(0)), np.array([0, len(words)]), 1, int(levels.max()))
        found = held.levels(keys)
        assert (found >= levels).all() and (found > levels).mean() < 0.05
        assert (held.levels(rng.integers(0, 1 << 63, 20_000, dtype=np.uint64)) > 0).mean() < 0.05
    full = lm_scoring.Filter(np.full(9, ~np.uint64(0)), np.array([0, 8]), 1, 5)
    assert (full.levels(keys[:100]) == 5).all()


# -- 4 --

def rake(cells, targets, rounds=12):
    total = sum(cells.values())
    w = {c: n / total for c, n in cells.items()}

    def margins():
        out = [Counter() for _ in range(3)]
        for c, x in w.items():
            for m in range(3):
                out[m][c[m]] += x
        return out

    aims = [{k: targets[m].get(k, x) if isinstance(targets[m], dict) else x ** targets[m] for k, x in have.items()} for m, have in enumerate(margins())]
    aims = [{k: x / sum(aim.values()) for k, x in aim.items()} for aim in aims]
    before = math.inf
    while True:
        for _ in range(rounds):
            for m in range(3):
                have = margins()[m]
                w = {c: x * aims[m][c[m]] / have[c[m]] for c, x in w.items()}
        gap = max(abs(x - aims[m][k]) for m, have in enumerate(margins()) for k, x in have.items())
        if gap <= mixing.TOLERANCE or gap > 0.9 * before:
            return w, aims, gap, margins()
        before = gap


@pytest.mark.parametrize("targets", [{}, {"source": {"s0": 0.7, "s1": 0.1, "zz": 9.0}, "lang": 1.0}])
def test_mixing(spark, docs, targets):
    got = mixing.mix(docs, targets).collect()
    cells, tokens = Counter(), 0
    for r in got:
        cells[r["source"], r["lang"], r["topic"]] += r["n_tokens"]
        tokens += r["n_tokens"]
    w, aims, gap, margins = rake(cells, [targets.get(m, 0.5) for m in mixing.MARGINS])
    for r in got:
        assert r["share"] == pytest.approx(w[r["source"], r["lang"], r["topic"]])
        u = int(hashlib.md5(f"17:{r['doc_id']}".encode()).hexdigest()[:13], 16) / 2**52
        assert r["kept"] == (u < r["p"]) and 0 <= r["p"] <= 1
    assert gap <= mixing.TOLERANCE  # all three marginals, not just the last one
    for have, aim in zip(margins, aims, strict=True):
        assert have == pytest.approx(aim, abs=1e-4)
    fitted = mixing.rake(mixing.aimed(mixing.cells_of(mixing.mark(docs)), targets))
    assert mixing.gap(fitted) == pytest.approx(gap, abs=1e-9)
    assert sum(r["p"] * r["n_tokens"] for r in got) == pytest.approx(0.5 * tokens)
    kept = {r["doc_id"] for r in got if r["kept"]}
    sampled = mixing.sample(docs, targets=targets)
    assert sampled.columns == docs.columns and {r["doc_id"] for r in sampled.collect()} == kept
    assert mixing.mix(docs.limit(0)).count() == 0 and mixing.sample(docs.limit(0)).count() == 0


# -- 5 --

def bag(text):
    w = words(text)
    return Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else Counter([tuple(w)] if w else [])


def jaccard(a, b):
    union = sum((a | b).values())
    return sum((a & b).values()) / union if union else 0.0


def test_classes(spark, texts):
    rng = random.Random(2)
    base = [" ".join(rng.choice("abcdefghijklmnopqrstuvwxyz") * 2 + str(rng.randrange(99)) for _ in range(120)) for _ in range(6)]

    def edited(t, n):
        w = t.split()
        for _ in range(n):
            w[rng.randrange(len(w))] = f"new{rng.random()}"
        return " ".join(w)

    every = [*texts, *base, *(edited(b, n) for b in base for n in (1, 1, 2, 3, 6, 12)), base[0].upper(), base[0].replace(" ", ", ")]
    bags = [bag(t) for t in every]
    root = list(range(len(every)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(every)):
        for j in range(i):
            if bags[i] and bags[j] and jaccard(bags[i], bags[j]) >= 0.8:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    df = spark.createDataFrame([(k, t, k) for k, t in enumerate(every)] + [(None, base[0], 0), (len(texts), base[0], 0)], "doc_id long, text string, class_id int").repartition(4)
    got = near_dedup.classes(df)
    assert {(r["doc_id"], r["class_id"]) for r in got.collect()} == {(k, find(k)) for k in range(len(every))} | {(None, None)}
    assert got.count() == len(every) + 2
    kept = near_dedup.keep_one(df)
    assert kept.columns == df.columns
    assert sorted(r["doc_id"] for r in kept.where("doc_id is not null").select("doc_id").collect()) == sorted({find(k) for k in range(len(every))})
    assert kept.where("doc_id is null").count() == 1
    assert near_dedup.classes(df.limit(0)).count() == 0 and near_dedup.keep_one(df.limit(0)).count() == 0


def test_one_id_on_several_texts(spark):
    a, b, c = (" ".join(f"{x}{k}" for k in range(30)) for x in "abc")
    rows = [(3, b, "x"), (5, a, "y"), (5, b, "z"), (7, c, "u"), (7, c, "u"), (7, a, "v"), (9, c + " more", "w"), (None, c, "n"), (11, None, "e"), (11, "", "f")]
    df = spark.createDataFrame(rows, "doc_id long, text string, near_id string").repartition(3)
    got = sorted((r["doc_id"], r["class_id"], r["kept"]) for r in near_dedup.classes(df).where("doc_id is not null").collect())
    assert got == sorted([(3, 3, True), (5, 5, True), (5, 3, False), (7, 7, True), (7, 7, True), (7, 5, False), (9, 7, False), (11, 11, True), (11, 11, True)])
    kept = near_dedup.keep_one(df)
    assert kept.columns == df.columns
    assert sorted(map(repr, kept.collect())) == sorted(map(repr, spark.createDataFrame([(3, b, "x"), (5, a, "y"), (7, c, "u"), (None, c, "n"), (11, None, "e"), (11, "", "f")], df.schema).collect()))
    named = near_dedup.keep_one(df.withColumnRenamed("doc_id", "key").withColumnRenamed("text", "body"), id_col="key", text_col="body")
    assert named.count() == 6 and named.columns == ["key", "body", "near_id"]


def test_signatures_estimate_weighted_similarity():
    rng = np.random.default_rng(5)
    errors = []
    for _ in range(40):
        h = rng.integers(0, 1 << 63, 30, dtype=np.uint64)
        a, b = rng.integers(0, 9, 30), rng.integers(0, 9, 30)
        sides = [near_dedup.signatures(np.zeros((w > 0).sum(), np.int64), h[w > 0], w[w > 0], 1, 512)[0] for w in (a, b)]
        errors.append((sides[0] == sides[1]).mean() - np.minimum(a, b).sum() / np.maximum(a, b).sum())
    assert abs(np.mean(errors)) < 0.01 and np.std(errors) < 0.035


def test_large_groups_give_few_pairs(spark):
    rng = random.Random(8)
    base = [f"w{k}" for k in range(200)]
    rows = [(k, " ".join([*base[: rng.randrange(200)], f"x{k}", *base]) if k % 50 == 0 else " ".join(base[:k] + [f"x{k}"] + base[k:])) for k in range(150)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    made = near_dedup.sketches(df).select("id", "signature")
    assert near_dedup.candidates(made).count() <= 150 * near_dedup.LEADERS * near_dedup.CUTS * 2
    near = [k for k in range(150) if k % 50]
    assert len({r["class_id"] for r in near_dedup.classes(df).where(F.col("doc_id").isin(near)).collect()}) == 1


def test_links_between_members_that_lead_no_bucket(spark):
    rng = random.Random(4)
    fresh = lambda n: [f"u{rng.random()}" for _ in range(n)]
    base = fresh(200)
    texts = [base[:150] + fresh(50) for _ in range(120)] + [base[:160] + fresh(40) for _ in range(120)]  # about 0.6 and 0.65 similar to each other
    first = len(texts)
    for k in range(12):  # pairs of high ids, similar to each other only
        own = base[:156] + fresh(44)
        texts += [own, own[:197] + fresh(3)]
    bags = [bag(" ".join(t)) for t in texts]
    links = {(i, j) for j in range(len(bags)) for i in range(j) if jaccard(bags[i], bags[j]) >= 0.8}
    assert links == {(first + 2 * k, first + 2 * k + 1) for k in range(12)}
    df = spark.createDataFrame([(k, " ".join(t)) for k, t in enumerate(texts)], "doc_id long, text string")
    got = {(r["class_id"], r["doc_id"]) for r in near_dedup.classes(df).where("not kept").collect()}
    assert got == links
    wanted = near_dedup.sketches(df).select("id", F.col("id").alias("doc"), "h1", "h2")
    bags_of = near_dedup._bags(df, wanted, "doc_id", "text", near_dedup.SHINGLE)
    pairs = {tuple(r) for r in near_dedup.hidden_pairs(df.select(F.col("doc_id").alias("id"), F.col("doc_id").alias("class")), bags_of, 0.8).collect()}
    assert links <= pairs and len(pairs) < 3 * len(texts)  # a shared template alone makes no pair


def test_id_filter(spark):
    ids = spark.range(0, 5000, 7).withColumnRenamed("id", "x")
    words = id_filter(ids, "x", 1 << 16)
    assert maybe_in(words, np.arange(0, 5000, 7)).all() and maybe_in(words, np.arange(10**6, 10**6 + 1000)).mean() < 0.05


# -- 6 --

def test_tokens_round_trip(spark, docs, texts, tmp_path):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(tokenizer_path())
    special = ["<|endoftext|> a<|startoftext|>,b", "<|ENDOFTEXT|> X"]
    df = docs.select("doc_id", "text", "kept").union(spark.createDataFrame([(2000 + k, t, 0) for k, t in enumerate(special)], "doc_id long, text string, kept int"))
    path = str(tmp_path / "out")
    token_output.write(df, path, tokenizer_path(), block_tokens=3000)
    got = sorted(token_output.read(spark, path, with_ids=True).collect(), key=lambda r: r["doc_id"])
    start = 0
    for r in got:
        t = special[r["doc_id"] - 2000] if r["doc_id"] >= 2000 else texts[r["doc_id"]]
        ids = [*tokenizer.encode(t or "", add_special_tokens=False).ids, 1]
        assert r["ids"] == ids and (r["start"], r["n_tokens"]) == (start, len(ids))
        assert r["ids_crc32"] == zlib.crc32(np.array(ids, "<u4").tobytes())
        start += len(ids)
    assert len(got) == len(texts) + 2 and spark.read.parquet(f"{path}/blocks").count() > 3
    empty = str(tmp_path / "empty")
    token_output.write(docs.limit(0), empty, tokenizer_path())
    assert token_output.read(spark, empty).count() == 0


def test_null_and_repeated_ids(spark, tmp_path):
    df = spark.createDataFrame([(None, "a"), (3, "b"), (3, "b"), (1, None)], "doc_id long, text string")
    token_output.write(df, str(tmp_path / "t"), tokenizer_path())
    rows = sorted(token_output.read(spark, str(tmp_path / "t")).collect(), key=lambda r: r["start"])
    assert [r["doc_id"] for r in rows] == [None, 1, 3, 3] and [r["n_tokens"] for r in rows] == [2, 1, 2, 2]


@pytest.mark.parametrize("sizes", [[1], [5, 5], [1, 1, 2, 3, 5, 8, 13, 21, 34, 55, 89, 144, 233, 377], list(range(1, 300))])
def test_code_lengths(sizes):
    counts = dict(enumerate(sizes))
    for most in (9, 20):
        lengths = token_output.code_lengths(counts, most)
        assert max(lengths.values()) <= max(most, (len(sizes) - 1).bit_length()) and sum(2.0**-k for k in lengths.values()) <= 1
    import heapq

    heap, cost = sizes[:], 0
    heapq.heapify(heap)
    while len(heap) > 1:
        both = heapq.heappop(heap) + heapq.heappop(heap)
        cost += both
        heapq.heappush(heap, both)
    assert sum(counts[s] * k for s, k in token_output.code_lengths(counts, 40).items()) == max(cost, sizes[0] if len(sizes) == 1 else 0)
    code = token_output.Code(token_output.code_lengths(counts, 12))
    rng = np.random.default_rng(1)
    for n in (0, 1, 7, 513, 5000):
        ids = rng.integers(0, len(sizes), n)
        payload, offsets = code.pack(ids, 512)
        assert code.unpack(payload, offsets, n, 512).tolist() == ids.tolist()


# -- 7 --

def test_targets_that_cannot_be_met_end_with_a_gap(spark):
    cells = spark.createDataFrame([("a", "x", "t", 1, 10), ("b", "y", "t", 1, 10)], "source string, lang string, topic string, docs long, tokens long")
    fitted = mixing.rake(mixing.aimed(cells, {"source": {"a": 0.9, "b": 0.1}, "lang": {"x": 0.2, "y": 0.8}, "topic": 1.0}))
    assert mixing.gap(fitted) == pytest.approx(0.7, abs=1e-6)


def test_folding():
    assert toxicity.fold("Ѕс\u200buм, 1D10T!") == " scum idiot " and toxicity.fold(None) == "  " and toxicity.fold("ＡＢ") == " ab "


def test_toxicity_learns_words_beginnings_and_exceptions(spark):
    rng = random.Random(3)
    filler = [f"{a}{b}{c}" for a in "bdfg" for b in "aeiou" for c in "klmn"]
    rows, labels = [], []
    for k in range(600):
        w = [rng.choice(filler) for _ in range(40)]
        bad = k % 5 == 0
        if bad:
            w[5:8] = [rng.choice(["grubbish", "vexo" + rng.choice("rstuv"), "nasty"]) for _ in range(3)]
        elif k % 7 == 0:
            w[9] = "vexonland"
        rows.append((k, " ".join(w)))
        labels.append((k, int(bad), 1))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    lexicon = toxicity.learn(docs.where("doc_id < 450"), spark.createDataFrame(labels, "doc_id long, toxic int, text int"))
    score = toxicity.scorer(spark, lexicon)
    got = {r["doc_id"]: r["s"] for r in docs.where("doc_id >= 450").select("doc_id", score("text").alias("s")).collect()}
    assert all((s >= 0.5) == (k % 5 == 0) for k, s in got.items())
    assert lexicon.score(lexicon.feature("GRUBB1SH n@sty vexоr " + "bak " * 20)) > 0.5  # folded
    assert lexicon.score(lexicon.feature(None)) < 0.5 and lexicon.score(lexicon.feature("bak " * 5000)) < 0.5
    kept = toxicity.reject(docs.withColumn("toxicity", F.lit(1)), spark.createDataFrame(labels, "doc_id long, toxic int, text int"))
    assert kept.columns == ["doc_id", "text", "toxicity"] and kept.count() == 480


@pytest.mark.parametrize("seed", [1, 2])
def test_scores_equal_a_plain_search(seed):
    """The lexicon's score by looking at every entry and word, without an automaton."""
    rng = random.Random(seed)
    letters = "abc0é"
    word = lambda: "".join(rng.choice(letters) for _ in range(rng.randint(1, 9)))
    texts = [" ".join(word() for _ in range(rng.randint(0, 60))) + rng.choice(["", "!", " "]) for _ in range(80)]
    every = [w for t in texts for w in toxicity.fold(t).split()]
    entries = {f" {w} ": rng.random() for w in rng.sample(every, 25)} | {f" {w[:4]}": rng.random() for w in every if len(w) > 5 and rng.random() < 0.1} | {f" {w[:4]}\x02": rng.random() for w in every if len(w) > 5 and rng.random() < 0.1}
    spared = frozenset(f" {w} " for w in rng.sample(every, 40))
    lexicon = toxicity.Lexicon(entries, spared, 2.0, -1.0)
    for t in texts:
        folded, hits = toxicity.fold(t), {}
        padded = folded.split()
        for e in {x.rstrip("\x02\x03") for x in entries}:
            for w in padded:
                span = f" {w} "
                if span.startswith(e) and not (span in spared and len(span) > len(e)) and not (e in spared):
                    hits.setdefault(e, set()).add(f" {w}")
        total = sum(max([entries.get(e, 0.0), *(entries.get(e + m, 0.0) for m, n in toxicity.SEVERAL.items() if len(some) >= n)]) for e, some in hits.items())
        assert lexicon.feature(t) == pytest.approx(total / math.log2(8 + folded.count(" "))), t


def test_nothing_to_learn(spark, docs):
    labels = spark.createDataFrame([(1, None), (None, 1), (2, 0)], "doc_id long, toxic int")
    assert toxicity.reject(docs, labels).count() == docs.count()
    assert toxicity.reject(docs.limit(0), labels.limit(0)).count() == 0


def test_held_out_fold(spark):
    rows = spark.range(50).select("id", held_out(F.col("id"), 0).alias("h")).collect()
    assert all(r["h"] == (zlib.crc32(str(r["id"]).encode()) % 5 == 0) for r in rows)
    assert spark.range(1).select(held_out(F.lit(None).cast("long"), 0)).first()[0] is False


# -- 8 --

@pytest.mark.parametrize("block", [1 << 20, 40])
def test_decontamination(spark, docs, texts, block):
    items = [(1, " ".join(words(texts[3])[4:30])), (2, " ".join(words(texts[5])[:10]).upper()), (3, "one two"), (4, ""), (5, None), (6, "absent words here"), (10, "one two"), (None, "one"), (3, "one two"), (7, "word " * 12), (8, "😀 emoji")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = by_id(decontamination.contamination(docs, bench, block=block))
    for k, t in enumerate(texts):
        w, hit, found = words(t), set(), set()
        for item, text in items:
            q = words(text)
            n = min(10, len(q))
            if item is None or not n:
                continue
            for window in {tuple(q[s : s + n]) for s in range(len(q) - n + 1)}:
                at = [s for s in range(len(w) - n + 1) if tuple(w[s : s + n]) == window]
                hit.update(i for s in at for i in range(s, s + n))
                found |= {str(item)} if at else set()
        r = got[k]
        assert (r["n_words"], r["n_hit"], r["n_items"], r["contaminated"]) == (len(w), len(hit), len(found), bool(hit)), k
        assert r["items_sha256"] == hashlib.sha256(",".join(sorted(found)).encode()).hexdigest()
    clean = decontamination.clean(docs, bench, block=block)
    assert clean.columns == docs.columns and {r["doc_id"] for r in clean.collect()} == {k for k, r in got.items() if not r["contaminated"]}
    assert decontamination.clean(docs, bench.limit(0)).count() == docs.count() and decontamination.contamination(docs.limit(0), bench).count() == 0


# -- 9 --

def test_quality(docs, texts):
    got = by_id(quality_rules.judge(docs))
    for k, t in enumerate(texts):
        w, r = SPACED.findall(t or ""), got[k]
        seen, dup, dup_ink, again = set(), 0, 0, []
        for line in (t or "").split("\n"):
            if SPACED.search(line):
                dup += line in seen
                dup_ink += len("".join(SPACED.findall(line))) * (line in seen)
                again += [line in seen] * len(SPACED.findall(line))
                seen.add(line)
        windows = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
        rep = {j for i in range(len(w) - 2) if windows[tuple(w[i : i + 3])] > 1 for j in range(i, i + 3)}
        chars = sum(map(len, w))
        assert (r["n_words"], r["word_chars"], r["n_dup_lines"], r["n_repeat_words"]) == (len(w), chars, dup, len(rep)), k
        assert r["n_symbols"] == sum(c in "#*$%&|<>" for c in t or "")
        assert r["base_failed"] == (len(w) < 50 or 100 * len(rep) > 50 * len(w)) and not (r["base_failed"] and r["kept"])
        assert r["line_share"] == pytest.approx(dup_ink / max(1, chars))
        for n in quality_rules.REPEAT_LIMITS:
            before, cover = set(), set()
            for i in range(len(w) - n + 1):
                if tuple(w[i : i + n]) in before:
                    cover.update(range(i, i + n))
                before.add(tuple(w[i : i + n]))
            assert r[f"repeat_share_{n}"] == pytest.approx(sum(len(w[i]) for i in cover if not again[i]) / max(1, chars)), (k, n)
        for n in quality_rules.TOP_LIMITS:
            grams = Counter(tuple(w[i : i + n]) for i in range(len(w) - n + 1))
            top = max((c * sum(map(len, g)) for g, c in grams.items() if c > 1), default=0)
            assert r[f"top_share_{n}"] == pytest.approx(min(1.0, top / max(1, chars))), (k, n)
    assert quality_rules.judge(docs.limit(0)).count() == 0


# -- 10 --

@pytest.mark.parametrize("bits", [256, 0])
def test_line_dedup(spark, docs, texts, bits, monkeypatch):
    if not bits:
        monkeypatch.setattr(line_dedup, "LEAST_BITS", 7)  # a full filter: everything is suspected
    line = "A Line of More than twenty letters"
    more = [f"{line}\nown {k} own own own own own\n \t{line.lower()} \x0b\n{line}\u00a0" for k in range(4)] + ["é" * 20, "É" * 20, "é" * 20 + " ", "é" * 20 + "\n" + "é" * 19]
    every = dict(enumerate(texts)) | {500 + k: t for k, t in enumerate(more)}
    df = docs.select("doc_id", "text", F.lit(1).alias("keys")).union(spark.createDataFrame([(500 + k, t, 1) for k, t in enumerate(more)] + [(None, line, 1)], "doc_id long, text string, keys int"))
    strip = " \t\n\x0b\x0c\r"
    key = lambda x: x.strip(strip).translate(LOWER)
    holders = {}
    for k, t in every.items():
        for x in (t or "").split("\n"):
            if len(key(x)) >= 20:
                holders.setdefault(key(x), set()).add(k)
    got = by_id(line_dedup.dedup(df, bits_per_doc=bits or 1))
    assert len(got) == len(every) + 1
    for k, t in every.items():
        parts = (t or "").split("\n")
        kept = [x for x in parts if len(holders.get(key(x), ())) < 3 or max(holders[key(x)]) == k]
        r = got[k]
        assert (r["n_lines"], r["n_dropped"], r["text"]) == (len(parts), len(parts) - len(kept), "\n".join(kept)), k
        assert r["kept_sha256"] == hashlib.sha256("\n".join(kept).encode()).hexdigest()
    assert got[None]["n_dropped"] == 0 and line_dedup.dedup(df.limit(0)).count() == 0
    assert line_dedup.dedup(df, keep_text=False).columns == ["doc_id", "n_lines", "n_dropped", "kept_sha256"]
