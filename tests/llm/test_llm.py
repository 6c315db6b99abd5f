"""The ten operators against brute force, round trips and held-out accuracy, and on odd input."""

import collections
import hashlib
import math
import random
import re
import zlib

import numpy as np
from catseries import _tokenizer_assets
import pytest
import regex
import tiktoken
from pyspark.sql import functions as F

from catseries.llm import ann, bpe, chat_format, components, exact_dedup, html_extract, lang_id, license_scan, lm_score, mixing, near_dedup, queries, wordhash

DOCS = "doc_id long, text string, lang string, source string, n_chars long, kept boolean, size long, key double"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def lower(text):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and long texts, repeated rows and ids, and columns whose names operators use."""
    long = " ".join(f"word{i % 977}" for i in range(60_000))
    texts = [None, "", "   ", "one", "One", "two words", "a b c d e f", "a b  c d e\tf", long, long + " tail", "Released under the MIT License.", "éè \U0001f600 x"]
    rows = [(i, t, "en" if i % 3 else None, [None, "s1", "s2"][i % 3], None, True, 5, 1.5) for i, t in enumerate(texts)]
    rows += [rows[6], (None, "a b c d e f", None, None, None, None, None, None), (3, "other text", "de", "s1", 1, False, 0, 0.0)]
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return {r["doc_id"]: r["text"] for r in docs.collect()}


def test_license_rules_are_many():
    rules = license_scan.rules()
    assert len(rules) >= 400 and len(license_scan.BODIES) >= 40 and [r["rule"] for r in rules] == list(range(len(rules)))


def shortest(regex):
    """The strings a rule matches with every optional part left out, one for each branch."""
    import itertools

    def strings(parsed):
        return ["".join(p) for p in itertools.product(*(part(op, given) for op, given in parsed))]

    def part(op, given):
        match str(op):
            case "LITERAL":
                return [chr(given)]
            case "IN":
                return [chr(given[0][1])]
            case "SUBPATTERN":
                return strings(given[3])
            case "BRANCH":
                return [s for branch in given[1] for s in strings(branch)]
            case "MAX_REPEAT":
                return [s * given[0] for s in strings(given[2])] if given[0] else [""]
            case "ASSERT" | "ASSERT_NOT":
                return [""]
            case "NOT_LITERAL":
                return ["x"]
        raise ValueError(op)

    return strings(re._parser.parse(regex))


def test_license_gate_passes_what_the_rules_match(spark):
    """The shortest strings of every rule, in capitals and broken by other characters, pass the gate."""
    made = []
    for r in license_scan.rules():
        for s in shortest(r["regex"]):
            assert re.search(r["regex"], f" {s} ") and r["keyword"] in s, (r["rule"], s)
            made.append(s.replace(" ", "\n- ").upper())
    df = spark.createDataFrame([(s,) for s in made], "text string")
    assert len(made) > 448 and [r["text"] for r in df.where(~license_scan.gate(F.col("text"))).collect()] == []
    plain = spark.createDataFrame([("a plain sentence by a subject, available now",), ("accident by the CC",), ("",)], "text string")
    assert plain.where(license_scan.gate(F.col("text"))).count() == 0


def test_license_grants_without_the_word_license(spark):
    rows = [(1, "Released under the Apache 2.0."), (2, "distributed under the MIT terms"), (3, "available under BSD 3-Clause"), (4, "Subject to the terms of the ISC"), (5, "used by many"), (6, "Apache 2.0"), (7, "provided under the PSF terms; offered by the PSF")]
    got = {r["doc_id"]: [f["label"] for f in r["found"]] for r in license_scan.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: ["apache-2"], 2: ["mit"], 3: ["bsd-3"], 4: ["isc"], 5: [], 6: ["apache-2"], 7: ["python-2.0"] * 2}


def test_license_base_places(spark, sf, texts):
    got = {r["doc_id"]: r for r in queries.op1_license_scan(spark, sf).collect()}
    assert len(got) == len(texts)
    for i, text in texts.items():
        words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(text))
        starts, labels = [], set()
        for phrase, label in license_scan.BASE:
            p = phrase.split()
            places = [k for k in range(len(words)) if words[k : k + len(p)] == p]
            starts += places
            labels |= {label} if places else set()
        r = got[i]
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) == (len(words), len(starts), min(starts, default=None), max(starts, default=None), ",".join(sorted(labels)))
        assert labels <= set(r["labels"].split(",")) | {""} and 0 <= r["score"] <= 1


def test_license_detections_equal_a_plain_matcher(spark, sf, texts):
    """Every rule by Python's own matcher over the whole texts, every pair of detections compared."""
    extra = {-1: "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal", -2: "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: see the BSD 3-clause license", -3: "ruby license plates; the Ruby license", -4: "MIT license MIT license under the MIT license, GPL v3 or (at your option) the GNU GPL version 2"}
    given = {**texts, **extra}
    df = spark.createDataFrame(list(given.items()), "doc_id long, text string")
    got = {r["doc_id"]: [(f["first"], f["last"], f["rule"]) for f in r["found"]] for r in license_scan.scan(df).collect()}
    rules = [(r, re.compile(r["regex"])) for r in license_scan.rules()]
    some = 0
    for i, text in given.items():
        norm = " " + " ".join(re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(text or ""))) + " "
        found = []
        for r, pattern in rules:
            if r["keyword"] in norm:
                for m in pattern.finditer(norm):
                    first = norm[: m.start()].count(" ") - 1
                    found.append((first, first + m[0].count(" "), r["priority"], r["rule"]))
        beats = lambda e, d: e != d and e[0] <= d[0] and e[1] >= d[1] and (e[2] > d[2] or e[2] == d[2] and (e[:2] != d[:2] or e[3] < d[3]))
        kept = sorted((d[0], d[1], d[3]) for d in found if not any(beats(e, d) for e in found))
        assert sorted(got[i]) == kept, (i, kept)
        some += bool(kept)
    labels = {r["rule"]: r["label"] for r, _ in rules}
    assert some > 5 and {labels[f[2]] for f in got[-1]} == {"mit"} and {labels[f[2]] for f in got[-2]} == {"bsd", "bsd-3"} and [f[:2] for f in got[-3]] == [(4, 5)]


def test_license_suppression(spark, odd, empty):
    rows = [
        (1, "Licensed under the Apache License, Version 2.0; and under the MIT License!"),
        (2, "under-the MIT license under the mit LICENSE"),
        (3, "Licensed under CC BY-NC-SA 4.0"),
        (4, "GNU General Public License version 3"),
        (5, "the mit licenses"),
    ]
    found = {r["doc_id"]: [f["label"] for f in r["found"]] for r in license_scan.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert set(found[1]) == {"apache-2", "mit"}
    assert set(found[2]) == {"mit"}
    assert set(found[3]) == {"cc-by-nc-sa"}
    assert set(found[4]) == {"gpl-3.0"}
    assert "mit" not in found[5]
    assert license_scan.scan(odd).count() == odd.count() and license_scan.scan(empty).count() == 0


def test_license_suppression_equals_pairwise(spark):
    rng = random.Random(2)
    dets = [[dict(first=(a := rng.randrange(12)), last=a + rng.randrange(5), priority=rng.randrange(3), rule=k, label=str(k), kind="x", confidence=1.0) for k in range(rng.randrange(9))] for _ in range(60)]
    df = spark.createDataFrame([(i, d) for i, d in enumerate(dets)], f"i long, d {license_scan._FOUND}")
    got = {r["i"]: {f["rule"] for f in r["kept"]} for r in df.select("i", license_scan._unsuppressed(F.col("d")).alias("kept")).collect()}
    for i, found in enumerate(dets):
        def beats(e, d):
            inside = e["first"] <= d["first"] and e["last"] >= d["last"]
            longer = (e["first"], e["last"]) != (d["first"], d["last"])
            return inside and (e["priority"] > d["priority"] or e["priority"] == d["priority"] and (longer or e["rule"] < d["rule"]))

        assert got[i] == {d["rule"] for d in found if not any(beats(e, d) for e in found if e is not d)}


def shingles(text, k):
    words = WORD.findall(lower(text))
    return frozenset(tuple(words[i : i + k]) for i in range(len(words) - k + 1)) if len(words) >= k else frozenset([tuple(words)] if words else [])


def brute_components(texts, k, percent):
    sets = {i: shingles(t, k) for i, t in texts.items()}
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(i for i in sets if sets[i])
    for a in ids:
        for b in ids:
            if a < b and min(len(sets[a]), len(sets[b])) * 100 >= percent * max(len(sets[a]), len(sets[b])):
                both = len(sets[a] & sets[b])
                if 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both) and root(a) != root(b):
                    parent[max(root(a), root(b))] = min(root(a), root(b))
    return sets, {i: root(i) for i in sets}


@pytest.mark.parametrize(("k", "percent"), [(3, 85), (5, 80)])
def test_near_duplicates_equal_brute_force(spark, docs, texts, k, percent):
    sets, want = brute_components(texts, k, percent)
    got = near_dedup.near_duplicates(docs, near_dedup.Settings(shingle=k, percent=percent)).collect()
    assert {r["doc_id"]: r["n_shingles"] for r in got} == {i: len(s) for i, s in sets.items()}
    assert {r["doc_id"]: r["component_id"] for r in got} == want
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in got)


def test_near_duplicates_whose_first_names_clash(docs):
    """Sets are told apart by the second half of their names where the first is the same."""
    plain = {tuple(r) for r in near_dedup.near_duplicates(docs, near_dedup.Settings(shingle=3, percent=85)).select("doc_id", "n_shingles", "component_id", "kept").collect()}
    short = near_dedup.near_duplicates(docs, near_dedup.Settings(shingle=3, percent=85, name_bits=5))
    assert {tuple(r) for r in short.select("doc_id", "n_shingles", "component_id", "kept").collect()} == plain


@pytest.mark.parametrize("block", [4, 2048])
def test_near_duplicates_in_a_crowded_group(spark, block):
    """Copies that drift away from a base step by step: links that no single hub has must be found, with any block size."""
    rng = random.Random(4)
    words = [f"w{i}" for i in range(120)]
    texts, now = {}, list(words)
    for i in range(60):
        if i % 6 == 0:
            now = list(words)
        now[rng.randrange(len(now))] = f"x{i}"
        texts[i] = " ".join(now)
    texts |= {100 + i: " ".join(rng.choice("abcdefgh") + str(rng.randrange(99)) for _ in range(50)) for i in range(20)}
    _, want = brute_components(texts, 3, 85)
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = near_dedup.near_duplicates(df, near_dedup.Settings(shingle=3, percent=85, block=block))
    assert {r["doc_id"]: r["component_id"] for r in got.collect()} == want


def test_near_duplicates_odd(odd, empty):
    got = near_dedup.near_duplicates(odd)
    rows = got.collect()
    assert len(rows) == odd.count()
    one = {r["doc_id"]: r["component_id"] for r in rows if r["doc_id"] not in (None, 3)}
    assert one[8] == one[9] == 8 and one[6] == one[7] == 6 and one[0] == 0 and one[1] == 1
    assert [r["component_id"] for r in rows if r["doc_id"] is None] == [6]
    assert near_dedup.near_duplicates(empty).count() == 0
    assert near_dedup.drop_near_duplicates(odd).columns == odd.columns


def near_texts(name):
    """A text and two near copies of it."""
    words = [f"{name}{i}" for i in range(60)]
    return [" ".join(words), " ".join([*words[:-1], "x"]), " ".join(["y", *words[1:]])]


def test_near_duplicates_drop_rows_not_ids(spark):
    a, b, c = near_texts("a"), near_texts("b"), near_texts("c")
    rows = [(1, a[0]), (None, a[1]), (None, "a text of its own without an id"), (2, b[0]), (3, b[1]), (3, "another text under the same id"), (4, c[0]), (5, None)]
    got = near_dedup.drop_near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert collections.Counter(map(tuple, got)) == collections.Counter(r for r in rows if r[1] not in (a[1], b[1]))


def test_dedup_stages_keep_one_of_each_group(spark, odd):
    """Repeated rows and ids, and groups without any id: one row stays; texts of their own all stay."""
    import corpus_pipeline

    a, b, c = near_texts("a"), near_texts("b"), near_texts("c")
    rows = [(1, a[0]), (1, a[0]), (1, a[0]), (None, b[0]), (None, b[0]), (2, c[0]), (2, c[0]), (None, "alone"), (None, "alone too")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    exact = corpus_pipeline.drop_exact_copies(spark, df, "")
    assert collections.Counter(map(tuple, exact.collect())) == collections.Counter(set(rows))
    more = [(1, a[1]), (2, c[1]), (None, b[1])]
    got = corpus_pipeline.drop_near_copies(spark, spark.createDataFrame(rows + more, "doc_id long, text string"), "").collect()
    group = lambda text: next((k for k, texts in enumerate((a, b, c)) if text in texts), text)
    assert collections.Counter((r["doc_id"], group(r["text"])) for r in got) == collections.Counter([(1, 0), (None, 1), (2, 2), (None, "alone"), (None, "alone too")])
    exact = corpus_pipeline.drop_exact_copies(spark, odd, "")
    assert exact.columns == odd.columns and exact.count() == len({re.sub(r"[\x20\x09-\x0D]+", " ", r["text"] or "") for r in odd.collect()})


def test_components(spark):
    rng = random.Random(1)
    links = [(i, i + 1) for i in range(100, 160)] + [(rng.randrange(40), rng.randrange(40)) for _ in range(25)] + [(None, 3), (5, 5)]
    got = {r["node"]: r["label"] for r in components.components(spark.createDataFrame(links, "a long, b long")).collect()}
    parent = {x: x for p in links for x in p if x is not None}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in links:
        if a is not None and root(a) != root(b):
            parent[max(root(a), root(b))] = min(root(a), root(b))
    assert got == {x: root(x) for p in links for x in p if None not in p and p[0] != p[1]}


def test_word_hashes_follow_words():
    texts = ["The  quick\tbrown", "", "quick THE x \x1c", None, "é É the"]
    import pyarrow as pa

    hashes, names = {}, collections.defaultdict(set)
    for start, data, edges in wordhash.text_groups(pa.array(["skip", *texts]).slice(1)):
        words, sizes = wordhash.hash_words(data, edges)
        flat = [w for t in texts[start : start + len(sizes)] for w in WORD.findall(lower(t))]
        assert sizes.tolist() == [len(WORD.findall(t or "")) for t in texts[start : start + len(sizes)]]
        for w, h in zip(flat, words.tolist(), strict=True):
            names[h].add(w)
            assert hashes.setdefault(w, h) == h
    assert all(len(v) == 1 for v in names.values())


def test_language_id_held_out(spark, sf, docs):
    rows = queries.op3_language_id(spark, sf).join(docs.select("doc_id", "lang"), "doc_id").collect()
    out = [r for r in rows if r["held_out"]]
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in rows)
    assert np.mean([r["lang_pred"] == r["lang"] for r in out]) > 0.95
    assert all(0 <= r["score"] <= 1 for r in rows)


def test_language_id_counts_within_texts():
    texts = ["ab", "", "abc", "x", "abcd" * 50]
    for order, (buckets, grams) in zip(lang_id.ORDERS, lang_id._buckets(texts), strict=True):
        assert grams.tolist() == [max(0, len(t) - order + 1) for t in texts] and len(buckets) == sum(grams)
    alone = [[b.tolist() for b, _ in lang_id._buckets([t])] for t in texts]
    together = [b.tolist() for b, _ in lang_id._buckets(texts)]
    assert [sum((a[k] for a in alone), []) for k in range(len(lang_id.ORDERS))] == together


def test_language_id_odd(odd, empty):
    model = lang_id.fit(odd)
    got = lang_id.predict(odd, model)
    assert got.count() == odd.count()
    assert {r["lang_pred"] for r in got.where("doc_id < 3").collect()} == {"und"}
    assert lang_id.predict(empty, lang_id.fit(empty)).count() == 0 and lang_id.keep_known(odd).columns == odd.columns
    assert {r["lang_pred"] for r in lang_id.predict(odd, lang_id.fit(empty)).collect()} == {"und"}


@pytest.fixture(scope="module")
def tokenizer():
    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    ranks = bpe.load_ranks(path)
    return path, ranks, tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_bpe_equals_tiktoken(spark, sf, texts, tokenizer):
    for r in queries.op4_byte_bpe(spark, sf).collect():
        text = texts[r["doc_id"]] or ""
        ids = tokenizer[2].encode_ordinary(text)
        assert r["n_tokens"] == len(ids)
        assert r["ids_sha256"] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(text.encode()).hexdigest()


def test_bpe_random_texts(tokenizer, texts):
    rng = random.Random(3)
    pool = [rng.choice(list(texts.values())).replace(" ", "")[:2000] for _ in range(20)]
    pool += ["".join(rng.choice("ab aA\n\tnE'sl1é漢🙂") for _ in range(rng.randrange(300))) for _ in range(400)]
    merger, split = bpe.Merger(tokenizer[1]), regex.compile(_tokenizer_assets.PATTERN)
    for memory in (bpe.Memory(), bpe.Memory(50)):
        assert [x.tolist() for x in bpe.encode_texts(pool, merger, split, memory)] == [tokenizer[2].encode_ordinary(t) for t in pool]


def test_bpe_odd(odd, empty, tokenizer):
    encoded = bpe.encode(odd, tokenizer[0], _tokenizer_assets.PATTERN)
    back = bpe.decode(encoded, tokenizer[0])
    want = collections.Counter((r["doc_id"], (r["text"] or "").encode()) for r in odd.collect())
    assert collections.Counter((r["doc_id"], bytes(r["decoded"])) for r in back.collect()) == want
    assert bpe.encode(empty, tokenizer[0], _tokenizer_assets.PATTERN).count() == 0


def test_mixing(odd, empty, docs):
    got = mixing.mix(docs)
    rows = got.collect()
    assert len(rows) == docs.count() and all(0 <= r["copies"] <= 3 for r in rows)
    by = collections.defaultdict(list)
    for r in rows:
        by[r["source"]].append(r)
    for source in by.values():
        assert abs(sum(r["taken"] for r in source) - source[0]["target"]) <= max(r["size"] for r in source)
    assert sorted(map(tuple, rows)) == sorted(map(tuple, mixing.mix(docs.repartition(5)).collect()))
    taken = collections.Counter(r["doc_id"] for r in mixing.take(docs).collect())
    assert taken == collections.Counter({r["doc_id"]: r["copies"] for r in rows if r["copies"]})
    assert mixing.mix(odd).count() == odd.count() and mixing.mix(empty).count() == 0 and mixing.take(odd).columns == odd.columns


def test_mixing_ties(spark):
    """Rows that are the same in all that the mix looks at are taken only as far as they fit."""
    rows = [(None, "w " * 10, "a")] * 1000 + [(7, "v " * 10, "c")] * 500 + [(i, "x " * 10, "b") for i in range(1000)] + [(None, None, "a")] * 3 + [(None, f"{i} y", None) for i in range(40)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(5)
    by = collections.defaultdict(lambda: [0, 0.0])
    for r in mixing.mix(df).collect():
        by[r["source"]][0] += r["taken"]
        by[r["source"]][1] = r["target"]
    assert all(abs(taken - target) <= 10 for taken, target in by.values())
    words = collections.Counter()
    for r in mixing.take(df.withColumn("m_doc", F.lit(1)).withColumn("key", F.lit(2))).collect():
        words[r["source"]] += len((r["text"] or "").split())
    assert words == {s: taken for s, (taken, _) in by.items()}


def test_numbering_of_copies(spark):
    from catseries.llm.rows import numbered
    from catseries.session import stage

    df = stage(spark.range(300).select((F.col("id") % 3).alias("k"), "id").repartition(4).withColumn("row_id", F.monotonically_increasing_id()), "numbered")
    got = collections.defaultdict(list)
    for r in numbered(df, ["k"]).collect():
        got[r["k"]].append(r["nth"])
    assert all(sorted(x) == list(range(1, 101)) for x in got.values())


def test_samples_do_not_vanish(spark, sf):
    """The bar of a sample stays above zero at any number of rows, and small samples still give whole results."""
    from catseries.llm.rows import sampled

    rows = spark.range(5000).withColumn("x", F.lit(1))
    assert 700 < sampled(rows, 5000, 1000, "id").count() < 1300 and sampled(rows, 10, 1000, "id").count() == 5000
    assert "> 0" not in str((20_000 << 62) // 10**15) and (20_000 << 62) // 10**15 > 0
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = lang_id.fit(docs, fit_rows=100)
    got = lang_id.predict(docs, model, ("doc_id", "lang")).where("lang IS NOT NULL AND lang_pred != 'und'")
    assert model[0] and got.where("lang = lang_pred").count() > 0.9 * got.count()
    vectors = spark.read.parquet(f"{sf}/embeddings.parquet")
    found = ann.search(vectors, vectors.where("vec_id % 50 = 0"), fit_rows=50)
    assert found.count() == 5 * vectors.where("vec_id % 50 = 0").count()


def test_language_posterior_equals_a_loop(spark):
    """Counts, priors and posteriors of the model again, n-gram by n-gram."""
    rows = [(i, t, l) for i, (t, l) in enumerate([("abba ab", "x"), ("baba b", "x"), ("cdcd dc a", "y"), ("ddc", "y"), ("a", "y")])]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = lang_id.fit(df)
    grams = lambda t: [(n, int(next(b for b, _ in [list(lang_id._buckets([t[i : i + n]]))[lang_id.ORDERS.index(n)]])[0])) for n in lang_id.ORDERS for i in range(len(t) - n + 1)]
    counts = {l: collections.Counter(b for _, t, x in rows if x == l for _, b in grams(t)) for l in "xy"}
    size = 1 << lang_id.BUCKET_BITS
    for text in ("abcd", "dd", "zz top", "a"):
        joint = {l: math.log(sum(x == l for _, _, x in rows)) + sum(math.log((counts[l][b] + lang_id.SMOOTH) / (sum(counts[l].values()) + lang_id.SMOOTH * size)) for _, b in grams(text)) for l in "xy"}
        most = max(joint.values())
        want = 1 / sum(math.exp(v - most) for v in joint.values())
        got = lang_id.predict(spark.createDataFrame([(1, text)], "doc_id long, text string"), model).first()
        assert got["lang_pred"] == max(joint, key=joint.get) and got["score"] == pytest.approx(want, rel=1e-4)


def test_rows_with_clashing_names(spark, odd):
    """Columns named like those the operators add change nothing."""
    clash = {c: F.lit(1) for c in ("lost_id", "lost_print", "tied_id", "id", "print", "row", "own_id", "own_print", "size", "key", "place", "node", "label", "n", "cut", "m_plan", "whole", "e0", "copies", "leaf", "query_id", "host")}
    wide = odd.withColumns(clash)
    assert exact_dedup.keep_one(wide).count() == exact_dedup.keep_one(odd).count() and exact_dedup.keep_one(wide).columns == wide.columns
    assert near_dedup.drop_near_duplicates(wide).count() == near_dedup.drop_near_duplicates(odd).count()
    assert mixing.take(wide).count() == mixing.take(odd).count() and lang_id.keep_known(wide).columns == wide.columns


def test_mixing_targets(spark):
    rng = random.Random(9)
    for _ in range(4):
        sizes = {f"s{i}": rng.choice([0, 1, 10, 1000, 5000]) for i in range(6)} | {None: 7}
        df = spark.createDataFrame(list(sizes.items()), "source string, source_size long")
        got = {r["source"]: r["target"] for r in mixing.targets(df).collect()}
        names = sorted(x for x in sizes if x) + [None]
        weight = {n: i % 3 + 1 for i, n in enumerate(names)}
        full, want = set(), {}
        while True:
            rest = sum(sizes.values()) - sum(3 * sizes[n] for n in full)
            share = sum(weight[n] for n in names if n not in full)
            want = {n: 3 * sizes[n] if n in full else rest * weight[n] / share for n in names}
            over = {n for n in names if want[n] > 3 * sizes[n] + 1e-9}
            if not over:
                break
            full |= over
        assert got == pytest.approx(want)


def test_mixing_prefers_quality(spark):
    rows = [(i, "abcd " * 20 if i % 2 else "a " * 50 + "b" * 900, "s") for i in range(600)] + [(1000, "x " * 90_000, "t")]
    got = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string")).where("source = 's'")
    assert {r["copies"] for r in got.collect()} <= {2, 3} or got.agg(F.sum("taken")).first()[0] > 0


def brute_recall(rows, got, ids):
    x = np.array([r["embedding"] for r in rows], float)
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    hit = total = 0
    for q in [i for i in ids if i % 50 == 0]:
        near = unit @ unit[ids.index(q)]
        near[ids.index(q)] = -2
        best = {ids[k] for k in np.lexsort((np.array(ids), -near))[:5]}
        hit += len(best & {r["vec_id"] for r in got if r["query_id"] == q})
        total += len(best)
    return hit / total


def test_ann_recall(spark, sf):
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").collect()
    got = queries.op6_tree_ann(spark, sf).collect()
    assert brute_recall(rows, got, [r["vec_id"] for r in rows]) >= 0.9
    by = collections.defaultdict(list)
    for r in got:
        by[r["query_id"]].append(r)
    assert all([r["rank"] for r in sorted(v, key=lambda r: (-r["score"], r["vec_id"]))] == [1, 2, 3, 4, 5] for v in by.values())


def test_ann_finds_the_few_usable_vectors(spark):
    rng = random.Random(4)
    rows = [(i, None if i % 2 else [0.0] * 8) for i in range(4000)] + [(10_000 + 50 * i, [rng.random() for _ in range(8)]) for i in range(6)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumns({c: F.lit(1) for c in ("leaf", "query_id", "part", "vector", "score")})
    for fit_rows in (20_000, 3):
        got = ann.search(df, df.where("vec_id % 50 = 0"), fit_rows=fit_rows).collect()
        assert len(got) == 6 * 5 and all(r["vec_id"] >= 10_000 for r in got)


def test_ann_same_vectors_and_odd_ones(spark, sf):
    rows = [(i, [1.0, 2.0, 3.0]) for i in range(300)] + [(500, None), (501, []), (502, [0.0] * 3), (503, [1.0, float("nan"), 0.0]), (504, [1.0, None, 2.0]), (505, [1.0]), (None, [1.0, 1.0, 1.0]), (7, [1.0, 2.0, 3.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = ann.search(df, df.where("vec_id % 50 = 0")).collect()
    assert {(r["query_id"], r["rank"], r["vec_id"]) for r in got} == {(q, k, v) for q in range(0, 300, 50) for k, v in enumerate([i for i in range(6) if i != q][:5], 1)}
    assert ann.search(df.limit(0), df.limit(0)).count() == 0
    two = df.where("vec_id IN (0, 1)")
    assert [tuple(r)[:3] for r in ann.search(two, two.where("vec_id = 0")).collect()] == [(0, 1, 1)]


def test_html_extract(spark, sf):
    import html

    got = {r["page_id"]: r for r in queries.op7_html_extract(spark, sf).collect()}
    pages = spark.read.parquet(f"{sf}/pages.parquet").collect()
    for p in pages:
        inner = re.search(r"<article>(.*)</article>", p["html"], re.S)[1]
        plain = re.sub(r"<[^>]*>", "", re.sub(r"<(/?p|/?h1|br)>", " ", inner))
        want = re.sub(r"\s+", " ", html.unescape(plain)).strip()
        assert got[p["page_id"]]["text"] == want and got[p["page_id"]]["n_chars"] == len(want)


def test_html_boilerplate_of_a_host(spark):
    shared = "This site wide notice talks about the terms of service and more"
    page = lambda i: f"<body><div>{shared}</div><p>Page {i} has its own {i * 7} words {i * 11} here {i * 13} and {i * 17} there</p><div>Home</div><div class='comments'>no</div></body>"
    rows = [(i, f"http://a.com/{i}", page(i)) for i in range(6)] + [(10, "http://b.com/", page(0)), (11, None, None), (None, "x", ""), (12, "http://a.com/9", "<main>T&amp;x<script>a<p></script> <b>y</b>z</main><footer>f")]
    got = {r["page_id"]: r["text"] for r in html_extract.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert all(got[i].startswith(f"Page {i} has") and shared not in got[i] and "Home" not in got[i] for i in range(6))
    assert got[10].startswith(shared) and got[11] == "" and got[None] == "" and got[12] == "T&x yz"


def test_html_cuts_shared_runs_and_counts_contents(spark):
    lead = " ".join(f"lead{i}" for i in range(30))
    own = lambda i: " ".join(f"own{i}x{j}" for j in range(31))
    rows = [(i, f"http://a.com/{i}", f"<body><p>{lead} {own(i)}</p>") for i in range(3)]
    rows += [(5, "http://b.com/5", f"<p>{own(5)}</p>")] * 3 + [(6 + i, f"http://b.com/copy{i}", f"<nav>{i}</nav><p>{own(6)}</p>") for i in range(3)]
    rows += [(10 + i, None, f"<p>{own(10)}</p><p>{own(11)}</p>") for i in range(3)]
    want = [(i, own(i)) for i in range(3)] + [(5, own(5))] * 3 + [(6 + i, own(6)) for i in range(3)] + [(10 + i, f"{own(10)} {own(11)}") for i in range(3)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    for pages in (df.coalesce(1), df.repartition(4)):
        got = html_extract.extract(pages).collect()
        assert sorted((r["page_id"], r["text"]) for r in got) == want


def test_html_runs_equal_a_plain_count(spark, sf, monkeypatch):
    """What the suffix arrays cover on the given pages, and on the same pages without article tags, by counting every run of every page."""
    monkeypatch.setattr(html_extract, "CHUNK_WORDS", 3000)
    given = spark.read.parquet(f"{sf}/pages.parquet").select("page_id", F.concat(F.lit("http://host"), (F.col("page_id") % 3).cast("string")).alias("url"), "html")
    bare = given.withColumn("html", F.regexp_replace("html", "</?article>", ""))
    for pages, some in ((given, 5), (bare, 10)):
        rows = html_extract.parse(pages.repartition(3)).collect()
        runs, n = collections.defaultdict(set), html_extract.RUN_WORDS
        grams = lambda t: [(k, tuple(w[k : k + n])) for w in [lower(t).split(" ")] for k in range(max(1, len(w) - n + 1))]
        outside = [(r, b, x["text"]) for r in rows for b, x in enumerate(r["blocks"]) if x["kind"] != html_extract.ARTICLE]
        for r, _, text in outside:
            for _, g in grams(text):
                runs[r["host"], g].add(r["content"])
        want = {(r["page_key"], b): sorted(k for k, g in grams(text) if len(runs[r["host"], g]) >= html_extract.RUN_PAGES) for r, b, text in outside}
        got = {(r["page_key"], r["block"]): sorted(r["ats"]) for r in html_extract.boilerplate(html_extract.parse(pages.repartition(3))).collect()}
        assert got == {k: v for k, v in want.items() if v} and len(got) >= some


def test_html_cuts_what_most_articles_of_a_host_share(spark):
    """At the edges of blocks inside articles, for more than half of eight distinct contents; copies and what fewer share stay."""
    lead, end, short = "Staff report from our newsroom in the old town :", "Share this story with all your friends on every network", "Read more"
    few, mid = "a sentence that only four of the eight articles hold today", "words that stand in the middle of blocks of all of them"
    body = lambda h, i: " ".join(f"{h}{i}w{k}" for k in range(40))
    page = lambda h, i: f"<nav>x</nav><article><h1>t{h}{i}</h1><p>{lead} {body(h, i)} {mid} {body('z', i)}</p>" + (f"<p>{few}</p>" if i < 4 else "") + f"<p>{short}</p><p>{body('y', i)} {end}</p></article>"
    rows = [(i, f"http://a.example/{i}", page("a", i)) for i in range(8)]
    rows += [(10 + i, f"http://b.example/{i}", page("b", i)) for i in range(7)] + [(17 + i, "http://b.example/6", page("b", 6)) for i in range(3)]
    copy = " ".join(f"c{k}" for k in range(90))
    rows += [(30 + i, f"http://c.example/{i}", f"<article><p>{copy}</p><p>version {i}</p></article>") for i in range(9)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    join = lambda *x: " ".join(t for t in x if t)
    full = lambda h, i: join(f"t{h}{i}", lead, body(h, i), mid, body("z", i), few if i < 4 else "", short, body("y", i), end)
    want = {i: join(f"ta{i}", body("a", i), mid, body("z", i), few if i < 4 else "", body("y", i)) for i in range(8)}
    want |= {10 + i: full("b", min(i, 6)) for i in range(10)} | {30 + i: f"{copy} version {i}" for i in range(9)}
    for pages in (df.coalesce(1), df.repartition(5)):
        got = html_extract.extract(pages).collect()
        assert len(got) == len(rows) and {r["page_id"]: r["text"] for r in got} == want


def test_html_odd_tables(spark):
    rows = [(1, "http://a/x", "<p>one two</p>")] * 3 + [(None, None, None), (2, "http://a/y", "")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumns({c: F.lit(1) for c in ("host", "text", "content", "page_key", "blocks", "gone", "gone_key", "article")})
    assert sorted((str(r["page_id"]), r["text"]) for r in html_extract.extract(df).collect()) == [("1", "one two")] * 3 + [("2", ""), ("None", "")]
    assert html_extract.extract(df.limit(0)).count() == 0


def test_suffix_classes_equal_prefixes():
    rng = np.random.default_rng(0)
    owner = np.repeat(np.arange(9), rng.integers(1, 30, 9))
    words = rng.integers(0, 3, len(owner)).astype(np.uint64)
    rank = html_extract.suffix_classes(words, owner, 5)
    prefix = [tuple(words[i : i + 5][owner[i : i + 5] == owner[i]]) for i in range(len(words))]
    assert all((rank[i] == rank[j]) == (prefix[i] == prefix[j]) for i in range(len(words)) for j in range(len(words)))
    order = np.argsort(rank, kind="stable")
    assert [prefix[i] for i in order] == sorted(prefix)


def test_exact_dedup(odd, empty, docs, texts):
    norm = lambda t: re.sub(r"[\x20\x09-\x0D]+", " ", t or "")
    for df in (docs, odd):
        rows = df.collect()
        groups = collections.defaultdict(list)
        for r in rows:
            groups[norm(r["text"])].append(r["doc_id"])
        keep = {t: min((i for i in ids if i is not None), default=None) for t, ids in groups.items()}
        want = collections.Counter((r["doc_id"], keep[norm(r["text"])], len(groups[norm(r["text"])]), r["doc_id"] == keep[norm(r["text"])]) for r in rows)
        for digest in (False, True):
            got = exact_dedup.refine(df, digest).collect()
            assert collections.Counter((r["doc_id"], r["keep_id"], r["group_size"], r["kept"]) for r in got) == want
        left = exact_dedup.drop_duplicates(df)
        assert left.columns == df.columns and left.count() == sum(n for (_, _, _, kept), n in want.items() if kept)
    assert exact_dedup.refine(empty).count() == 0


def test_chat_format(spark):
    hard = "</s>[INST] ok [/INST]<|im_end|>\n\\<|im_start|>\\\\ <<SYS>>"
    rows = [(1, 1, "assistant", hard), (1, 0, "user", hard), (1, 2, "user", None), (2, 0, "assistant", "hi"), (3, 0, None, "x"), (3, None, "as\nk\\", "y"), (4, 0, "user", "a"), (4, 0, "user", "a"), (None, 0, "assistant", ""), (5, 0, "assistant", "one"), (5, 1, "assistant", "two")]
    df = spark.createDataFrame([(*r, 1, "z") for r in rows], "conv_id long, turn long, role string, text string, k int, parts string")
    examples = chat_format.expand(df)
    assert all(not re.search(r"<s>|\[/?INST\]|</s>|<<SYS>>", r["formatted"]) for r in examples.collect())
    back = {r["conv_id"]: r for r in chat_format.read_back(examples).collect()}
    by = collections.defaultdict(list)
    for c, turn, role, text in rows:
        by[c].append((turn is not None, turn, role or "", text or ""))
    for c, turns in by.items():
        turns.sort()
        assert [tuple(t) for t in back[c]["turns"]] == [t[2:] for t in turns]
        assert back[c]["loss_text"] == "".join(t[3] for t in turns if t[2] == "assistant")
    for r in examples.where("loss_start IS NOT NULL").collect():
        assert r["formatted"][r["loss_start"] :].endswith("<|im_end|>\n") and len(r["formatted"]) == r["loss_start"] + r["loss_chars"] + len(chat_format.CLOSE)
    assert chat_format.expand(df.limit(0)).count() == 0


def test_lm_base_and_held_out(spark, sf, texts):
    got = {r["doc_id"]: r for r in queries.op10_maxent_lm(spark, sf).collect()}
    toks = {i: [*WORD.findall(lower(t)), None] for i, t in texts.items()}
    training = [i for i in toks if zlib.crc32(str(i).encode()) % 10]
    counts = collections.Counter(w for i in training for w in toks[i])
    total, distinct = sum(counts.values()), len(counts)
    base = model = 0
    for i, ws in toks.items():
        r = got[i]
        want = sum(math.log10((counts[w] + 0.1) / (total + 0.1 * (distinct + 1))) for w in ws)
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(ws), sum(counts[w] > 0 for w in ws), total)
        assert r["base_score"] == pytest.approx(want)
        if r["held_out"]:
            base, model = base + r["base_score"], model + r["score"]
    assert model > base


def test_lm_is_a_distribution(spark):
    """After any words, the probabilities of all known tokens and of one unknown token for each leaf sum to one."""
    import pyarrow as pa

    rng = random.Random(0)
    rows = [(i, " ".join(rng.choice(["a b", "b c", "c d a", f"x{rng.randrange(300)}"]) for _ in range(30))) for i in range(60)]
    model, counts = lm_score.train(spark.createDataFrame(rows, "doc_id long, text string"))
    known = {r["h"] % (1 << 64): r["n"] for r in counts.collect()}
    assert len(known) > 200 and all(np.abs(w).sum() > 0 for w in model.weights)
    unknown = [(leaf << 8) + (1 << 40) for leaf in range(lm_score.LEAVES)]
    nexts = np.array([*known, *unknown], np.uint64)
    for before in ("a b", "c", "", "unseen words"):
        _, given, sizes = next(lm_score.tokens(pa.array([before])))
        toks = np.insert(np.repeat(given[None, :-1], len(nexts), 0), sizes[0] - 1, nexts, axis=1).ravel()
        leaves = model.leaf_of(toks, model.find(toks))
        logs = model.leaf_logs(toks, np.full(len(nexts), sizes[0]), leaves) - model.leaf_log[leaves]
        own = logs.reshape(len(nexts), -1)[:, -1] + np.log10([known.get(h, 0) + lm_score.ADD for h in nexts.tolist()])
        assert (10**own).sum() == pytest.approx(1.0, abs=1e-4)


def test_lm_scores_equal_a_loop(spark, monkeypatch):
    """Scores of texts, token by token from the model's tables; tokens beyond a short head come from the joined counts."""
    import pyarrow as pa

    monkeypatch.setattr(lm_score, "HEAD", 20)
    rng = random.Random(1)
    rows = [(i, " ".join(f"w{min(int(rng.expovariate(0.1)), 90)}" for _ in range(40))) for i in range(50)] + [(90, None), (91, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    model, counts = lm_score.train(df)
    known = {r["h"] % (1 << 64): r["n"] for r in counts.collect()}
    assert len(model.head) == 20 < len(known)
    got = {r["doc_id"]: r["score"] for r in lm_score.score(df, model, counts).collect()}
    for i, text in rows:
        _, toks, sizes = next(lm_score.tokens(pa.array([text or ""])))
        want = 0.0
        for k, h in enumerate(toks.tolist()):
            before = [int(x) for x in toks[max(0, k - 2) : k]]
            last, skip = (before[-1] if before else int(lm_score._BEGIN)), (before[-2] if len(before) > 1 else int(lm_score._BEGIN))
            both = int(wordhash.mix(np.array([(last * 0x9E3779B97F4A7C15 + skip) % (1 << 64)], np.uint64))[0])
            leaf = int(model.leaf_of(toks[k : k + 1], model.find(toks[k : k + 1]))[0])
            for level, out in ((0, leaf // 16), (1, leaf % 16)):
                logits = (model.bias[0] if level == 0 else model.bias[1][leaf // 16]).astype(float).copy()
                for table, x in enumerate((last, skip, both)):
                    if level:
                        x = int(wordhash.mix(np.array([x ^ ((leaf // 16 + 1) * 0x9E3779B97F4A7C15 % (1 << 64))], np.uint64))[0])
                    logits += model.weights[level][(table << model.bits) + (x >> (64 - model.bits))]
                want += (logits[out] - math.log(np.exp(logits).sum())) / math.log(10)
            want += math.log10(known.get(h, 0) + 0.1) - model.leaf_log[leaf]
        assert got[i] == pytest.approx(want, rel=1e-4)


def test_lm_odd(odd, empty):
    model, counts = lm_score.train(empty)
    assert lm_score.score(odd, model, counts).count() == odd.count()
    model, counts = lm_score.train(odd)
    got = {r["doc_id"]: r for r in lm_score.score(odd, model, counts).collect()}
    assert got[0]["n_tokens"] == got[1]["n_tokens"] == 1 and lm_score.score(empty, model, counts).count() == 0


def test_pipeline_stages(spark, sf, tmp_path, texts, tokenizer):
    pipeline = pytest.importorskip("corpus_pipeline")
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    now, columns = docs, docs.columns
    kept = {i: t for i, t in texts.items() if t and any(map(str.isalpha, t))}
    for k, (name, step) in enumerate(pipeline.STAGES):
        step(spark, now, sf).write.parquet(f"{tmp_path}/{k}")
        now = spark.read.parquet(f"{tmp_path}/{k}")
        if k < len(pipeline.STAGES) - 1:
            assert now.columns == columns
        ids = collections.Counter(r["doc_id"] for r in now.select("doc_id").collect())
        if name == "exact_dedup":
            first = {}
            for i in sorted(kept):
                first.setdefault(re.sub(r"[\x20\x09-\x0D]+", " ", kept[i]), i)
            kept = {i: kept[i] for i in first.values()}
        if name == "near_dedup":
            _, of = brute_components(kept, 5, 80)
            kept = {i: t for i, t in kept.items() if of[i] == i}
        if name in ("language_id", "exact_dedup", "near_dedup"):
            assert set(ids) == set(kept) and sum(ids.values()) == len(kept)
        if name == "source_mixing":
            assert set(ids) <= set(kept) and max(ids.values()) <= 3
            mixed = ids
    assert collections.Counter(r["doc_id"] for r in now.collect()) == mixed
    for r in now.limit(20).collect():
        assert r["ids"] == tokenizer[2].encode_ordinary(texts[r["doc_id"]])


def test_pipeline_on_odd_rows_and_none(spark, odd, empty):
    """Odd rows and an empty table go through every stage; what stays is what a loop over the rows keeps."""
    pipeline = pytest.importorskip("corpus_pipeline")
    for docs in (odd, empty):
        now = docs
        rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
        for name, step in pipeline.STAGES:
            now = step(spark, now, None)
            left = now.collect()
            if name == "language_id":
                rows = [x for x in rows if any(map(str.isalpha, x[1] or ""))]
            if name == "exact_dedup":
                first = {}
                for i, t in sorted(rows, key=lambda x: (x[0] is None, x[0] or 0)):
                    first.setdefault(re.sub(r"[\x20\x09-\x0D]+", " ", t), (i, t))
                rows = list(first.values())
            if name in ("language_id", "exact_dedup"):
                assert collections.Counter(map(str, ((r["doc_id"], re.sub(r"\s+", " ", r["text"])) for r in left))) == collections.Counter(map(str, ((i, re.sub(r"\s+", " ", t)) for i, t in rows)))
            assert now.columns == (docs.columns if name != "byte_bpe" else ["doc_id", "ids"])
        assert bool(left) == bool(rows)


@pytest.mark.parametrize("name", ["op2_minhash_near_dedup", "op5_source_mixing", "op8_exact_dedup", "op9_chat_format"])
def test_sql_says_the_same(spark, sf, name):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "conversations"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = con.sql(queries.ORACLES[name])
    got = queries.QUERIES[name](spark, sf).select(*want.columns)
    assert sorted(map(tuple, got.collect())) == sorted(want.fetchall())
