"""The operators against brute force on small inputs, and their defined cases."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from trailmine.llm import cap_filters, licences, lines, metric_search, mixing, packing, quality, queries, repeats, shared, simhash, toxicity

ODD = "doc_id long, text string, lang string, source string, n_chars long, h int, id string"


@pytest.fixture(scope="module")
def docs(spark, data):
    return spark.read.parquet(f"{data}/documents.parquet")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, ties, repeated rows, clashing names."""
    long = " ".join(f"word{i}" for i in range(6000))
    rows = [(None, None), (None, ""), (1, None), (2, "A b c.\nLicensed under CC BY-NC 4.0."), (2, "A b c.\nLicensed under CC BY-NC 4.0."), (3, long), (4, long), (5, "x"), (6, "X "), (7, "y" * 900)]
    return spark.createDataFrame([(i, t, "en", "src0", len(t or ""), 1, "z") for i, t in rows], ODD)


def components(n, pairs):
    parent = list(range(n))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i, j in pairs:
        a, b = find(i), find(j)
        parent[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


# 1
def planted_vectors(seed=5, groups=12, size=9, loose=150, dims=64):
    rng = np.random.default_rng(seed)
    unit = lambda x: x / np.linalg.norm(x, axis=-1, keepdims=True)
    v = unit(rng.standard_normal((loose, dims)))
    for c in unit(rng.standard_normal((groups, dims))):
        v = np.concatenate((v, unit(c + 0.013 * rng.standard_normal((size, dims)))))
    return v


@pytest.mark.parametrize("block_rows", [2048, 4])
def test_cap_filters_against_all_pairs(spark, block_rows):
    v = planted_vectors()
    v[3] = v[4]
    label = [int(i % 2) for i in range(len(v))]
    rows = [(i, x.tolist(), lab) for i, (x, lab) in enumerate(zip(v, label, strict=True))]
    rows += [(900, None, 0), (901, [0.0] * 64, 0), (902, [float("nan")] * 64, 0), (903, v[0].tolist(), None), (904, [1.0, None], 0), (905, (2 * v[0]).tolist(), 0), (905, (2 * v[0]).tolist(), 0)]
    got = {r["vec_id"]: r for r in cap_filters.near_duplicates(spark, spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int"), block_rows=block_rows).collect()}
    v, label = np.concatenate((v, v[:1])), [*label, 0]
    close = (v @ v.T >= 0.98) & (np.array(label)[:, None] == np.array(label)) & ~np.eye(len(v), dtype=bool)
    ids = [*range(len(v) - 1), 905]
    root = components(len(v), zip(*np.nonzero(close), strict=True))
    for i, vec in enumerate(ids):
        assert (got[vec]["n_links"], got[vec]["component_id"], got[vec]["kept"]) == (close[i].sum(), ids[root[i]], root[i] == i)
    for vec in (900, 901, 902, 903, 904):
        assert tuple(got[vec]) == (vec, 0, vec, True)
    assert cap_filters.near_duplicates(spark, spark.createDataFrame([], "vec_id long, embedding array<float>, label int")).count() == 0


def test_list_decoding_finds_exactly_the_exceeding_filters():
    code = cap_filters.ProductCode(12, 0, parts=3, book=7, height=1.0)
    v = np.random.default_rng(0).standard_normal((40, 12))
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    s = [(v @ code.turn)[:, a:b] @ w for (a, b), w in zip(zip(code.cuts, code.cuts[1:], strict=False), code.books, strict=True)]
    total = s[0][:, :, None, None] + s[1][:, None, :, None] + s[2][:, None, None, :]
    for i, f in enumerate(code.filters(v)):
        assert sorted(f.tolist()) == np.flatnonzero(total[i].ravel() >= code.height).tolist()


# 2
def test_licences_by_hand(spark):
    mit, gpl = "Released under the MIT License.", "This work is licensed under the GNU General Public License, version 3."
    files = [(1, "a/LICENSE", f"{gpl}\nmore"), (2, "a/b/c/x.py", "code"), (3, "a/b/y.py", f"code\n{mit}"), (4, "z.py", "code\nunder the license of the work"), (5, None, mit), (6, "a/b/c/NOTICE", None), (7, "a/b/LICENSE.txt", f"\n{mit}"), (None, "q/r", "")]
    df = spark.createDataFrame(files, "doc_id long, path string, text string")
    got = {r["doc_id"]: (r["licence"], r["via"], r["source_dir"]) for r in licences.scan(spark, df).collect()}
    assert got == {1: ("GPL-3.0", "file", None), 2: ("MIT", "inherited", "a/b"), 3: ("MIT", "notice", None), 4: (None, None, None), 5: ("MIT", "file", None), 6: ("MIT", "inherited", "a/b"), 7: ("MIT", "file", None), None: (None, None, None)}


def test_licence_cosines_by_hand(spark, docs):
    total, counts = licences.frequencies(docs, "text", ["mit", "license", "the"])
    texts = [r["text"] for r in docs.collect()]
    assert total == len(texts) and counts.get("mit", 0) == sum("mit" in re.split("[^a-z0-9]+", t.lower()) for t in texts)
    vectors = licences.weights(total, counts)
    words = set(licences.telling(vectors))
    for _, t in licences.TEMPLATES:
        assert words & set(licences.terms(t))


@pytest.mark.parametrize("files", [20, 400])
def test_common_words_weigh_little_at_every_size(spark, files):
    rows = [(i, "ordinary words of this project, as it is") for i in range(files)]
    rows += [(files, "This project, as it is, is released under the MIT License."), (files, "Qwe rty uio asd fgh zxc released under the MIT License.")]
    df = spark.createDataFrame([(i, str(i), t) for i, t in rows], "doc_id long, path string, text string")
    got = {(r["doc_id"], r["cosine"]) for r in licences.scan(spark, df).collect() if r["cosine"] is not None}
    texts = [set(licences.terms(t)) for _, t in rows]
    idf = lambda w: np.log((len(rows) + 1) / (sum(w in t for t in texts) + 1)) + 1
    a, b = Counter(licences.terms(rows[-2][1])), Counter(licences.terms("Released under the MIT License."))
    size = lambda c: np.sqrt(sum((n * idf(w)) ** 2 for w, n in c.items()))
    assert [(i, pytest.approx(c, abs=1e-9)) for i, c in got] == [(files, sum(n * b[w] * idf(w) ** 2 for w, n in a.items()) / size(a) / size(b))]


def cosine_scan(rows, threshold=licences.THRESHOLD):
    """Best (licence, line, cosine) of each file, by plain counting over lines, headers and licence files."""
    words = [licences.terms(t or "") for _, _, t in rows]
    df, total = Counter(w for ws in words for w in set(ws)), len(rows)
    vector = lambda ws: {w: n * (np.log((total + 1) / (df[w] + 1)) + 1) for w, n in Counter(ws).items()}
    size = lambda v: np.sqrt(sum(x * x for x in v.values()))
    told = [(name, vector(licences.terms(t))) for name, t in licences.TEMPLATES]
    out = []
    for i, path, text in rows:
        text = text or ""
        every = text.split("\n")
        units = list(enumerate(every))
        start = next((k for k, x in enumerate(every) if x.strip()), None)
        if start is not None:
            end = next((k for k in range(start, len(every)) if not every[k].strip()), len(every))
            units.append((start, "\n".join(every[start:end])))
            if re.search(licences.NAMES, path or ""):
                units.append((start, text))
        scored = []
        for line, s in units:
            v = vector(licences.terms(s))
            for name, t in told:
                c = sum(x * t.get(w, 0) for w, x in v.items()) / size(v) / size(t) if v else 0
                if c >= threshold:
                    scored.append((-round(c, 9), line, name))
        c, line, name = min(scored, default=(None, None, None))
        out.append((i, name, line, None if c is None else round(-c, 6)))
    return Counter(out)


def test_licences_against_plain_counting(spark, docs):
    wrapped = "# This program is free software: you can redistribute it\n# and/or modify it under the terms of the GNU General Public\n# License as published by the Free Software Foundation, either\n# version 3 of the License, or (at your option) any later version.\n\nimport os"
    body = next(t for n, t in licences.NOTICES if n == "MIT" and len(t) > 100)
    more = [(90001, "p/a.py", wrapped), (90002, "p/LICENSE", f"\n \nMIT License\n\nCopyright (c) someone\n\n{body}"), (90003, "q/LICENSE", body.replace(" ", "\n", 9)), (90004, "q/x", "SPDX-License-Identifier: Apache-2.0\ncode"), (90005, "r", " \n\t\n"), (90006, None, None), (90007, "s/x", "Apache License\n Version 2.0, January 2004\n\nmore"), (90004, "q/x", "SPDX-License-Identifier: Apache-2.0\ncode"), (None, "t/u", "word " * 9000 + "MIT License")]
    rows = [(r["doc_id"], str(r["doc_id"]), r["text"]) for r in docs.collect()] + more
    df = spark.createDataFrame(rows, "doc_id long, path string, text string").selectExpr("*", "1 as unit", "2 as w")
    got = licences.scan(spark, df).collect()
    own = Counter((r["doc_id"], r["licence"] if r["via"] != "inherited" else None, r["line"], None if r["cosine"] is None else round(r["cosine"], 6)) for r in got)
    assert own == cosine_scan(rows)
    named = {r["doc_id"]: r["licence"] for r in got}
    assert [named[i] for i in range(90001, 90008)] == ["GPL-3.0", "MIT", "MIT", "Apache-2.0", None, None, "Apache-2.0"]
    assert licences.scan(spark, df.limit(0)).count() == 0


# 3
def one_by_one(lengths, capacity):
    room = []
    for n in sorted(lengths, reverse=True):
        fit = [i for i, r in enumerate(room) if r >= n]
        if fit:
            room[min(fit, key=lambda i: room[i])] -= n
        else:
            room.append(capacity - n)
    return sorted(room)


@pytest.mark.parametrize("seed", range(40))
def test_plan_is_best_fit_decreasing(seed):
    rnd = random.Random(seed)
    capacity = rnd.choice([10, 37, 64, 100])
    lengths = [rnd.choice([capacity // 3, capacity // 2, 7, 1]) if seed % 3 == 0 else rnd.randint(1, capacity) for _ in range(rnd.randint(0, 200))]
    runs, opened = packing.best_fit_plan(dict(Counter(lengths)), capacity)
    bins = defaultdict(list)
    for r in runs:
        for k in range(r.lo, r.hi):
            bins[r.first + (k - r.lo) // r.per].append((r.offset + (k - r.lo) % r.per * r.length, r.length))
    for parts in bins.values():
        at = 0
        for offset, n in sorted(parts):
            assert offset == at
            at += n
    assert sorted(capacity - sum(n for _, n in p) for p in bins.values()) == one_by_one(lengths, capacity) and opened == len(bins)


def test_packing_round_trip(spark, docs, odd):
    from tokenizers import Tokenizer

    path = queries.word_tokenizer()
    t = Tokenizer.from_file(path)
    for df in (docs, odd):
        rows = packing.pack(spark, df, path, with_ids=True).collect()
        want = Counter()
        for r in df.collect():
            ids = np.array([*t.encode(r["text"] or "", add_special_tokens=False).ids, 1], dtype="<u4")
            for k in range(0, len(ids), 4096):
                want[r["doc_id"], k // 4096, k, len(ids[k : k + 4096]), zlib.crc32(ids[k : k + 4096].tobytes())] += 1
        assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows) == want
        held = defaultdict(list)
        for r in rows:
            held[r["sequence_id"]].append((r["offset"], r["length"]))
        assert all(sum(n for _, n in p) <= 4096 and [o for o, _ in sorted(p)] == [sum(n for _, n in sorted(p)[:i]) for i in range(len(p))] for p in held.values())
    whole = packing.sequences(packing.pack(spark, docs, path, with_ids=True))
    assert whole.where("length(ids) <> 4 * length or length > 4096").count() == 0
    assert packing.pack(spark, docs.limit(0), path).count() == 0


def test_words_are_encoded_as_the_tokenizer_does():
    from tokenizers import Tokenizer

    path = queries.word_tokenizer()
    t, w = Tokenizer.from_file(path), packing.WordIds(path)
    for x in ("", "  áb c\nx", "<|endoftext|> hi<|startoftext|>there", "it's, can't... ok. É́. x\x1cy\x85z\xa0w Σας ΟΔΟΣ. 12,3. a.b,", "naïve,word. 'em. 'S", "日本語。テスト,", "Straße!! İx ªb² x_y ***a*** ×a don't"):
        assert w.encode([x])[0] == np.array(t.encode(x, add_special_tokens=False).ids, dtype="<u4").tobytes()


# 4
def removed(rows, length):
    raw = [(i, (t or "").encode()) for i, t in rows]
    seen = Counter(b[a : a + length] for _, b in raw for a in range(len(b) - length + 1))
    out = []
    for i, b in raw:
        gone = bytearray(len(b))
        for a in range(len(b) - length + 1):
            if seen[b[a : a + length]] > 1:
                gone[a : a + length] = b"\1" * length
        spans = sum(gone[k] and (not k or not gone[k - 1]) for k in range(len(b)))
        out.append((i, len(b), sum(gone), spans, hashlib.sha256(bytes(x for x, g in zip(b, gone, strict=True) if not g)).hexdigest()))
    return Counter(out)


@pytest.mark.parametrize("seed", range(3))
def test_repeats_against_every_window(spark, seed):
    rnd = random.Random(seed)
    parts = ["".join(rnd.choice("abé") for _ in range(rnd.randint(10, 60))) for _ in range(14)] + ["a" * 50, "ab" * 30]
    rows = [(i, "".join(rnd.choice(parts) + (rnd.choice("xyz") if rnd.random() < 0.3 else "") for _ in range(rnd.randint(0, 8)))) for i in range(60)] + [(None, None), (None, "abc"), (3, parts[0] * 2), (3, "q" * 100)]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as h", "2 as places")
    got = repeats.deduplicate(spark, df, length=40, gram=13, cells=4, with_bytes=True).collect()
    assert Counter(tuple(r)[:5] for r in got) == removed(rows, 40)
    assert all(r["n_kept"] == r["n_bytes"] - r["n_removed"] for r in got)
    assert all(hashlib.sha256(bytes(r["kept"] or b"")).hexdigest() == r["kept_sha256"] for r in got if r["n_removed"])


def test_repeats_on_documents(spark, docs, odd):
    for df in (docs, odd):
        assert Counter(tuple(r)[:5] for r in repeats.deduplicate(spark, df).collect()) == removed([(r["doc_id"], r["text"]) for r in df.collect()], 400)
    assert repeats.deduplicate(spark, docs.limit(0)).count() == 0


def test_levels_merge_geometrically(spark):
    folder = f"{shared.Scratch(spark, 'levels').root}/family"
    sizes, again = [], set()
    for b in range(6):
        index = repeats.SuffixFamily(spark, folder)  # opened anew for each batch
        keys = [k for k in range(b * 10, b * 10 + 15)] + [b * 10]
        batch = spark.createDataFrame([(k, k % 7, k, 1, b, 0, i, 0, 0) for i, k in enumerate(keys)], index.KIND)
        again |= {r["k"] for r in index.add(batch).collect()}
        sizes.append([n for n, _ in index.levels])
    assert sizes == [[1], [1, 1], [2, 1], [2, 1, 1], [4, 1], [4, 1, 1]]
    assert again == {k for b in range(6) for k in (b * 10, *(range(b * 10, b * 10 + 5) if b else ()))}
    index = repeats.SuffixFamily(spark, folder)
    assert index.suffixes().count() == 6 * 16 and {r["k"] for r in index.repeated().collect()} == again
    for _, level in index.levels:  # each file in the order of the bytes, and each file after the one before
        rows = [(r["a"], r["b"], r["k"], r["h"], r["p"], r["f"]) for r in index._read(level).withColumn("f", F.input_file_name()).collect()]
        assert all([r[:5] for r in rows if r[5] == f] == sorted(r[:5] for r in rows if r[5] == f) for f in {r[5] for r in rows})
        assert [r[:5] for r in sorted(rows, key=lambda r: (r[5].split("/")[-1], r[:5]))] == sorted(r[:5] for r in rows)


def test_suffixes_are_in_the_order_of_their_bytes(spark):
    rnd = random.Random(4)
    texts = ["".join(rnd.choice("aé\U0001f600z") for _ in range(300)) for _ in range(5)]
    rows = repeats.suffixes(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), length=40, gram=13).collect()
    by_text = {r["h"]: t.encode() for t in texts for r in spark.createDataFrame([(t,)], "t string").select(F.xxhash64("t").alias("h")).collect()}
    got = [by_text[r["h"]][r["p"] :][:13].ljust(16, b"\0") for r in sorted(rows, key=lambda r: (r["a"], r["b"]))]
    assert got == sorted(got) and len({r["h"] for r in rows}) == 5


def test_a_batch_is_added_to_a_stored_family(spark):
    rnd = random.Random(9)
    parts = ["".join(rnd.choice("abé") for _ in range(rnd.randint(10, 60))) for _ in range(12)]
    rows = [(i, "".join(rnd.choice(parts) for _ in range(rnd.randint(0, 8)))) for i in range(45)]
    folder = f"{shared.Scratch(spark, 'stored').root}/family"
    for n, at in enumerate((0, 15, 30)):
        df = spark.createDataFrame(rows[: at + 15], "doc_id long, text string")
        family = repeats.SuffixFamily(spark, folder)
        assert len(family.again) == n
        family.add(repeats.suffixes(df.where(F.col("doc_id") >= at), length=40, gram=13))
        got = repeats.deduplicate(spark, df, length=40, gram=13, cells=4, family=family).collect()
        assert Counter(tuple(r)[:5] for r in got) == removed(rows[: at + 15], 40)


# 5
def test_top_k_is_exact(spark):
    rng = np.random.default_rng(3)
    x = np.floor(256 * np.concatenate((rng.standard_normal((300, 8)) * 0.2, np.repeat(rng.standard_normal((4, 8)), 15, axis=0))))
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(1000, None), (1001, [float("inf")] * 8), (None, [1.0] * 8), (1002, [1.0] * 3)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("cell", F.lit(1))
    got = metric_search.top_k(spark, df, F.col("vec_id") % 10 == 0, 5, pivots=6, tree_rows=40).collect()
    want = []
    for q in range(0, len(x), 10):
        s = x @ x[q]
        order = [i for i in np.lexsort((np.arange(len(x)), -s)) if i != q][:5]
        want += [(q, k + 1, int(i), int(s[i])) for k, i in enumerate(order)]
    assert sorted(tuple(r) for r in got) == sorted(want)
    assert metric_search.top_k(spark, df.limit(0), F.lit(True), 5).count() == 0
    few = metric_search.top_k(spark, df.where("vec_id < 3"), F.col("vec_id") == 0, 5).collect()
    assert len(few) == 2


def test_tree_skips_by_the_triangle_inequality():
    rng = np.random.default_rng(1)
    centers = rng.standard_normal((30, 16)) * 100
    x = np.floor(np.repeat(centers, 40, axis=0) + rng.standard_normal((1200, 16)))
    top = float((x**2).sum(axis=1).max())
    tree = metric_search.MTree(np.arange(1200), x, np.sqrt(top - (x**2).sum(axis=1)))
    tree.seal()
    for q in (0, 777):
        got = tree.nearest(q, x[q], 5, float(x[q] @ x[q]) + top, float("-inf"))
        s = x @ x[q]
        assert got == [(s[i], i) for i in [i for i in np.lexsort((np.arange(1200), -s)) if i != q][:5]]


# 6 and 7
def auc(score, y):
    r = np.argsort(np.argsort(score))
    return (r[y == 1].mean() - (y.sum() - 1) / 2) / (y == 0).sum()


@pytest.fixture(scope="module")
def rated():
    import pandas as pd

    d, lab = (pd.read_parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    df = d.merge(lab, on="doc_id")
    return df.assign(out=[zlib.crc32(str(i).encode()) % 3 == 1 for i in df.doc_id])


def test_toxicity_on_held_out_rows(rated):
    fit, rest = rated[~rated.out], rated[rated.out]
    model = toxicity.train(fit.text.tolist(), fit.toxic.to_numpy(), (int((fit.toxic == 0).sum()), int((fit.toxic == 1).sum())))
    s, y = model.scores(np.array([model.features(t) for t in rest.text])), rest.toxic.to_numpy()
    assert auc(s, y) > 0.85 and y[s >= 0.7].mean() > 0.9 and (s[y == 0] >= 0.7).mean() < 0.02
    common = [w for w, _ in Counter(w for t in fit.text for w in set(t.lower().split())).most_common(50)]
    assert model.saving("moron") > 10 and np.mean([model.saving(w) for w in common]) < 3
    # Words joined by marks or without an end are looked at as a whole.
    assert model.saving("/".join(["xyz"] * 40 + ["moron"])) > 10 and model.features("a" * 5000)[-1] == 1


def test_windows_cover_whole_words():
    for word in ("a", "b" * 64, "c" * 65, "d" * 1000, "e-" * 300, "日本" * 70):
        got = list(toxicity.pieces(word))
        letters = [x for x in re.split(r"[\W_]+", word) if x]
        assert all(len(p) <= toxicity.LONGEST for p in got)
        if len(letters) == 1:
            at = -1
            for p in got:  # each part goes on where another one ended, or before
                at = max(at, word.index(p, max(0, at - toxicity.LONGEST)) + len(p)) if len(set(word)) > 2 else at
            assert sum(map(len, got)) >= len(word) and "".join(sorted(set("".join(got)))) == "".join(sorted(set(word)))
        else:
            assert got == letters
    text = "".join(chr(0x4E00 + k) for k in range(1000))
    starts = [text.index(p) for p in toxicity.pieces(text)]
    assert {k for p, a in zip(toxicity.pieces(text), starts, strict=True) for k in range(a, a + len(p))} == set(range(1000))


def test_toxicity_of_a_small_sample_and_of_two_trained_dictionaries():
    rnd = random.Random(6)
    word = lambda: "".join(rnd.choice("abdeghinorst") for _ in range(rnd.randint(2, 7)))
    for n in (12, 600):
        texts = [" ".join(word() for _ in range(60)) for _ in range(n)]
        toxic = np.array([int(i % 4 < 2) for i in range(n)])
        texts = [f"{t} vilewordx and {t[:40]} zukjunk" if y else t for t, y in zip(texts, toxic, strict=True)]
        model = toxicity.train(texts, toxic, (n // 2, n // 2))
        s = model.scores(np.array([model.features(t) for t in texts]))
        assert auc(s, toxic) > 0.95 and model.ordinary != model.toxic


def test_toxicity_defined_cases(spark, odd, data):
    labels = spark.read.parquet(f"{data}/labels.parquet")
    model = toxicity.fit(spark.read.parquet(f"{data}/documents.parquet"), labels)
    got = toxicity.score(odd, model).collect()
    assert len(got) == odd.count() and all(0 <= r["score"] <= 1 for r in got)
    none = toxicity.fit(odd, labels.limit(0))
    assert {r["score"] for r in toxicity.score(odd, none).collect()} == {0.0} and toxicity.score(odd.limit(0), model).count() == 0


def test_quality_on_held_out_rows(rated):
    grade = np.where(rated.quality == 0, 0, np.where(rated.toxic == 1, 1, 2))
    fit, rest = ~rated.out.to_numpy(), rated.out.to_numpy()
    model = quality.train(rated.text[fit].tolist(), grade[fit], 3)
    tails = model.tails(np.array([model.value(t) for t in rated.text[rest]]))
    assert np.all(np.diff(model.thresholds) > 0) and np.all(tails[:, 0] >= tails[:, 1])
    good = grade[rest] >= 1
    assert auc(tails[:, 0], good.astype(int)) > 0.95 and (tails[good, 0] >= 0.5).mean() > 0.995 and (tails[~good, 0] < 0.5).mean() > 0.7


def test_quality_defined_cases(spark, odd):
    one = quality.train(["a b", "c"], np.array([2, 2]), 3)
    got = quality.score(odd, one).collect()
    assert len(got) == odd.count() and all(r["accepted"] and r["expected_grade"] > 1.99 for r in got)
    none = quality.fit(odd, spark.createDataFrame([], "doc_id long, grade int"), 3)
    assert all(r["expected_grade"] < 0.01 for r in quality.score(odd, none).collect()) and quality.score(odd.limit(0), one).count() == 0


# 8
def plain_print(text, words):
    w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text))
    if not w:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(w[i : i + words]).encode(), 42) for i in range(max(1, len(w) - words + 1))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash_against_all_pairs(spark, docs, odd):
    for df in (docs, odd):
        rows = sorted(((r["doc_id"], r["text"] or "") for r in df.collect()), key=lambda r: (r[0] is None, r[0] or 0))
        fp = [plain_print(t, 3) for _, t in rows]
        root = components(len(fp), ((i, j) for i in range(len(fp)) for j in range(i) if (fp[i] ^ fp[j]).bit_count() <= 2))
        low = {r: min((rows[i][0] for i in range(len(fp)) if root[i] == r and rows[i][0] is not None), default=None) for r in root}
        want = Counter((rows[i][0], f"{fp[i]:016x}", low[root[i]]) for i in range(len(fp)))
        for shard_rows in (20_000, 0):
            assert Counter(tuple(r) for r in simhash.near_duplicates(spark, df, shard_rows=shard_rows).collect()) == want
    assert simhash.near_duplicates(spark, docs.limit(0)).count() == 0
    assert simhash.keep_one(spark, odd).count() == len({w[2] for w in want})


@pytest.mark.parametrize("radius,extra", [(2, 1), (4, 2)])
def test_shards_lose_no_pair(spark, radius, extra):
    rng = np.random.default_rng(radius)
    base = rng.integers(0, 1 << 63, 40, dtype=np.uint64)
    v = list({int(b) ^ sum(1 << int(k) for k in rng.choice(64, n, replace=False)) for b in base for n in range(5) for _ in range(3)})
    want = components(len(v), ((i, j) for i in range(len(v)) for j in range(i) if (v[i] ^ v[j]).bit_count() <= radius))
    df = spark.createDataFrame([(x - (1 << 64) if x >> 63 else x,) for x in v], "fp long")
    at = {x: i for i, x in enumerate(v)}
    for rows in (20_000, 0):
        pairs = [(at[r["a"] % (1 << 64)], at[r["b"] % (1 << 64)]) for r in simhash.link_shards(df, radius, extra, rows).collect()]
        assert components(len(v), pairs) == want


def test_pipeline_links_at_a_jaccard_of_0_8(spark, data):
    rnd = random.Random(8)
    texts = []
    for _ in range(12):
        base = [f"w{rnd.randrange(900)}" for _ in range(200)]
        for edits in (0, 1, 2, 3, 4, 6, 9):
            t = list(base)
            for at in rnd.sample(range(200), edits):
                t[at] = f"x{rnd.randrange(900)}"
            texts.append(" ".join(t))
    sets = [{" ".join(w[i : i + 5]) for i in range(len(w) - 4)} for w in map(str.split, texts)]
    fp = [plain_print(t, 5) for t in texts]
    near = lambda i, j: len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]) or (fp[i] ^ fp[j]).bit_count() <= 4
    root = components(len(texts), ((i, j) for i in range(len(texts)) for j in range(i) if near(i, j)))
    got = corpus_pipeline.drop_near_duplicates(spark, spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), data)
    assert {r["doc_id"] for r in got.collect()} == set(root)


# 9
def within_one(a, b):
    p = q = 0
    while p < min(len(a), len(b)) and a[p] == b[p]:
        p += 1
    while q < min(len(a), len(b)) - p and a[len(a) - 1 - q] == b[len(b) - 1 - q]:
        q += 1
    return abs(len(a) - len(b)) <= 1 and p + q >= max(len(a), len(b)) - 1


def without_lines(rows, least):
    seen, gone = {}, defaultdict(set)
    for i, t in sorted(rows):
        for k, line in enumerate(t.split("\n")):
            x = re.sub(r"\s+", " ", line).strip(" ").lower()
            if len(x) >= least:
                if any(within_one(x, y) for n in (-1, 0, 1) for y in seen.get(len(x) + n, ())):
                    gone[i].add(k)
                seen.setdefault(len(x), set()).add(x)
    out = {}
    for i, t in rows:
        kept = [x for k, x in enumerate(t.split("\n")) if k not in gone[i]]
        out[i] = "" if gone[i] and not any(len(x) >= least for x in kept) else "\n".join(kept)
    return out


@pytest.mark.parametrize("cap", [100_000, 0])
def test_lines_against_all_pairs(spark, cap, monkeypatch):
    monkeypatch.setattr(lines, "BROADCAST_ROWS", cap)
    rnd = random.Random(2)
    rows = [(i, "\n".join("".join(rnd.choice("ab ") for _ in range(rnd.choice([5, 6, 6, 7, 9]))) for _ in range(4))) for i in range(50)]
    got = {r["doc_id"]: r["text"] for r in lines.deduplicate(spark, spark.createDataFrame(rows, "doc_id long, text string"), least=5).collect()}
    assert got == without_lines(rows, 5)


def test_lines_on_documents(spark, docs, odd):
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    assert {r["doc_id"]: r["text"] for r in lines.deduplicate(spark, docs).collect()} == without_lines(rows, lines.MIN_CHARS)
    got = lines.deduplicate(spark, odd)
    assert got.columns == [*odd.columns, "_lines", "_dropped"] and got.count() == odd.count()
    assert {(r["doc_id"], (r["text"] or "")[:9]) for r in got.collect()} >= {(None, ""), (3, "word0 wor"), (4, ""), (2, "A b c.\nLi")}
    assert lines.deduplicate(spark, docs.limit(0)).count() == 0


def test_unique_short_lines_stay(spark):
    shared_line = "a line of boilerplate that two documents have"
    rows = [(1, shared_line), (2, f"{shared_line}\nroses\nviolets"), (3, f"{shared_line}\n\n")]
    got = {r["doc_id"]: (r["text"], r["_lines"], r["_dropped"]) for r in lines.deduplicate(spark, spark.createDataFrame(rows, "doc_id long, text string"), least=24).collect()}
    assert got == {1: (shared_line, 1, 0), 2: ("roses\nviolets", 3, 1), 3: ("", 3, 3)}


def test_short_lines_take_part(spark):
    texts = ["Home\nRead more\nA first unique line", "home\nRead  mare\nroses\n\nab", "Home\nx\nac", "y\n \nviolets", "Read more", "b\nabc\nread mor"]
    got = {r["doc_id"]: r["text"] for r in lines.deduplicate(spark, spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert got == {0: texts[0], 1: "roses\n\nab", 2: "x", 3: " \nviolets", 4: "", 5: ""}
    rnd = random.Random(3)
    rows = [(i, "\n".join("".join(rnd.choice("abcdef ") for _ in range(rnd.choice([0, 1, 2, 3, 4, 5, 8, 23, 24, 25]))) for _ in range(3))) for i in range(60)]
    rows += [(i + 60, t[:-1] + "g") for i, t in rows] + [(i + 120, t[:9] + t[10:]) for i, t in rows]
    got = {r["doc_id"]: r["text"] for r in lines.deduplicate(spark, spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == without_lines(rows, 1)


# 10
def test_mixing_meets_the_targets(spark, docs, data):
    labelled = docs.select("doc_id", F.col("lang").alias("domain"))
    weights = {"en": 0.4, "de": 0.2, "fr": 0.2, "es": 0.2}
    model = mixing.fit(spark, docs, labelled, weights)
    rows = mixing.with_rates(docs, model).collect()
    p, t, r = (np.array([x[c] for x in rows], dtype=float) for c in ("_posterior", "_tokens", "_rate"))
    mix = (r * t) @ p
    assert np.allclose(mix / mix.sum(), [weights[d] for d in model.domains], atol=1e-4) and r.min() >= 0.99
    assert np.allclose(p.sum(axis=1), 1) and np.mean([model.domains[i] == x["lang"] for i, x in zip(p.argmax(axis=1), rows, strict=True)]) > 0.95
    less = mixing.fit(spark, docs, labelled, {"en": 1.0}, total=1000.0)
    r = np.array([x["_rate"] for x in mixing.with_rates(docs, less).collect()])
    assert r.min() >= 0 and abs((r * t) @ p[:, less.domains.index("en")] - 1000) < 5
    drawn = mixing.draw(docs, model)
    assert drawn.columns == docs.columns and drawn.select("doc_id").distinct().count() == docs.count()


def test_mixing_defined_cases(spark, odd):
    labelled = odd.select("doc_id", F.lit("en").alias("domain"))
    none = mixing.fit(spark, odd, labelled.limit(0), {"en": 1.0})
    assert [r["_rate"] for r in mixing.with_rates(odd, none).collect()] == [1.0] * odd.count()
    one = mixing.fit(spark, odd, labelled, {"en": 1.0})
    assert mixing.draw(odd, one).count() >= odd.count() and mixing.fit(spark, odd.limit(0), labelled, {"en": 1.0}).steps == []


# The pipeline and the scratch tables.
def test_pipeline_stage_by_stage(spark, data, docs):
    stage = dict(corpus_pipeline.STAGES)
    assert [n.split()[0] for n in stage] == ["quality", "line", "simhash", "mixing", "best-fit"]
    after = {}
    df = docs
    for name, f in corpus_pipeline.STAGES[:-1]:
        df = shared.Scratch(spark, "t").keep(f(spark, df, data), "d")
        after[name.split()[0]] = {r["doc_id"]: r["text"] for r in df.collect()}
        assert df.columns == docs.columns
    assert set(after["quality"]) >= {r["doc_id"] for r in spark.read.parquet(f"{data}/labels.parquet").where("quality = 1").collect()}
    left = without_lines(sorted(after["quality"].items()), lines.MIN_CHARS)
    assert after["line"] == {i: t for i, t in left.items() if t}
    ids = sorted(after["line"])
    fp = [plain_print(after["line"][i], 5) for i in ids]
    root = components(len(ids), ((i, j) for i in range(len(ids)) for j in range(i) if (fp[i] ^ fp[j]).bit_count() <= 4))
    assert set(after["simhash"]) == {ids[r] for r in root} == set(after["mixing"])
    packed = corpus_pipeline.run(spark, data)
    assert {r["doc_id"] for r in packed.collect()} == set(after["mixing"])


def test_pipeline_stages_take_odd_rows(spark, data, odd):
    for _, f in corpus_pipeline.STAGES:
        for df in (odd, odd.limit(0)):
            out = f(spark, df, data)
            out.count()


@pytest.mark.parametrize("master", ["spark://host:7077", "yarn", "local-cluster[3,2,1000]"])
def test_a_cluster_must_name_its_shared_folder(master):
    from types import SimpleNamespace as Some

    context = Some(master=master, getCheckpointDir=lambda: None)
    with pytest.raises(ValueError, match="checkpoint"):
        shared.shared_folder(Some(conf=Some(get=lambda key, default: default), sparkContext=context))


def test_groups_stay_whole():
    import pandas as pd

    key = np.repeat(np.arange(30), np.random.default_rng(0).integers(1, 9, 30))
    df = pd.DataFrame({"k": key, "v": np.arange(len(key))})
    for size in (1, 3, 50):
        out = list(shared.whole_groups(iter([df.iloc[i : i + size] for i in range(0, len(df), size)]), "k"))
        assert pd.concat(out)["v"].tolist() == df["v"].tolist() and all(a["k"].iat[-1] < b["k"].iat[0] for a, b in zip(out, out[1:], strict=False))


def test_components_of_a_long_path(spark):
    edges = [(i, i + 1) for i in range(200)] + [(500, 501), (501, 502), (700, 700)]
    got = {r["node"]: r["root"] for r in shared.components(shared.Scratch(spark, "c"), spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    assert got == {**{i: 0 for i in range(1, 201)}, 501: 500, 502: 500}


def test_sketches_keep_pairs_at_the_similarity_and_bound_the_rest(spark):
    from trailmine.llm import simhash

    r = np.random.default_rng(11)
    rows, expected = [], []
    for i in range(120):
        n, j = int(r.integers(30, 300)), (0.8, 0.5)[i % 2]
        common = int(np.ceil(2 * n * j / (1 + j)))
        h = np.unique(r.integers(0, 1 << 64, 2 * n - common, dtype=np.uint64, endpoint=False))
        r.shuffle(h)
        rows.append((simhash.sketch(h[:n]).tolist(), simhash.sketch(h[n - common :]).tolist()))
        expected.append(i % 2 == 0)
    pairs = spark.createDataFrame(rows, "x array<long>, y array<long>")
    kept = [k for (k,) in pairs.select(simhash._sketches_allow(F.col("x"), F.col("y"), 0.8)).collect()]
    assert kept == expected
    assert simhash.sketch(np.zeros(0, np.uint64)).shape == (simhash.SKETCH_BITS // 64,)
