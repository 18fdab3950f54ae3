"""Small and awkward tables against brute force; the tables given are compared in full by the driver's SQL."""

import hashlib
import re
import uuid
from collections import Counter

import numpy as np
import pytest

from schema_digest.llm import byte_bpe, chat_format, components, decontaminate, license_scan, near_duplicates, pii, pivot_search, repeated_passages, run_length_index, toxicity

SPACE = re.compile(r"[^\x20\x09-\x0D]+")
LONG = " ".join(f"w{i % 97}x{i % 89}" for i in range(900))
TEXTS = [(0, LONG), (1, LONG), (2, LONG + " more words at the end"), (3, None), (4, ""), (5, "   "), (6, "One two"), (7, "one TWO"), (8, "a" * 1500), (9, " ".join(["tick tock"] * 300)), (10, LONG[:3000] + " zz " + LONG[3000:]), (None, "no id here"), (12, "É" * 500 + LONG[100:1200]), (12, "same id, other text")]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, "x", "y") for i, t in TEXTS], "doc_id long, text string, row string, ranges string")


def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string")


def test_near_duplicates(spark, docs):
    def grams(t):
        w = SPACE.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()

    sets = {i: grams(t) for i, t in TEXTS[:12] if i is not None}
    got = {r["doc_id"]: r for r in near_duplicates.classes(docs).collect() if r["doc_id"] in sets}
    for i, s in sets.items():
        linked = [j for j, o in sets.items() if s and o and 100 * len(s & o) >= 85 * len(s | o)]
        assert got[i]["n_shingles"] == len(s)
        assert got[i]["component_id"] == min(linked, default=i)
    assert near_duplicates.classes(empty(spark)).count() == 0


def test_near_duplicate_stage_takes_pairs_from_four_fifths_on(spark):
    def versions(tag, shared):
        common = [f"{tag}{i}" for i in range(shared)]
        return [" ".join(common + [f"{tag}{side}{i}" for i in range(110 - shared)]) for side in "xy"]

    # 96 of 116 shingles shared (0.828), and 94 of 118 (0.797)
    rows = list(enumerate(versions("a", 100) + versions("b", 98)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(r["doc_id"] for r in near_duplicates.remove_near_duplicates(spark, df, "").collect()) == [0, 2, 3]
    assert near_duplicates.classes(df).where("kept").count() == 4


def jobs_of(spark, run):
    """What run() returns, and the numbers of Spark jobs and of their stages, those that were skipped included."""
    context = spark.sparkContext
    context.setJobGroup(name := uuid.uuid4().hex, "counted")
    try:
        out = run()
    finally:
        context.setLocalProperty("spark.jobGroup.id", None)
        context.setLocalProperty("spark.job.description", None)
    seen = context.statusTracker()
    jobs = seen.getJobIdsForGroup(name)
    return out, len(jobs), sum(len(seen.getJobInfo(j).stageIds) for j in jobs)


def test_components_of_long_chains_and_stars_take_few_jobs(spark):
    rng = np.random.default_rng(7)
    links = [(i, i + 1) for i in range(400)] + [(2000 + i, 2000 + (i + 77) % 300) for i in range(300)] + [(900, i) for i in range(500, 530)] + [(1000 + int(x), 1000 + int(y)) for x, y in rng.integers(0, 60, (40, 2))] + [(-3, -3), (2**62, -(2**62)), (5, 4)]
    root = {n: n for link in links for n in link if link[0] != link[1]}
    for _ in root:
        for a, b in links:
            if a != b:
                root[a] = root[b] = min(root[a], root[b])
    df = spark.createDataFrame(links, "a long, b long")
    for most in (0, 35, components.TAIL):
        got, jobs, _ = jobs_of(spark, lambda m=most: [tuple(r) for r in components.components(df, m).select("node", "component").collect()])
        assert len(got) == len(root) and dict(got) == root, most
        assert jobs <= 150, (most, jobs)
    assert components.components(df.limit(0)).count() == 0


def test_near_duplicates_keep_the_plans_in_the_driver_small(spark, docs):
    got, jobs, stages = jobs_of(spark, lambda: near_duplicates.remove_near_duplicates(spark, docs, "").count())
    assert got and stages <= 100, (jobs, stages)


def test_repeated_passages(spark, docs):
    words = [(i, SPACE.findall(t or "")) for i, t in TEXTS]
    least = {}
    for i, w in words:
        for a in range(len(w) - 12) if i is not None else ():
            key = tuple(w[a : a + 13])
            least[key] = min(i, least.get(key, i))
    want = Counter()
    for i, w in words:
        gone = set()
        for a in range(len(w) - 12) if i is not None else ():
            if least[tuple(w[a : a + 13])] < i:
                gone |= set(range(a, a + 13))
        want[i, len(w), len(gone), " ".join(x for j, x in enumerate(w) if j not in gone)] += 1
    assert Counter(tuple(r)[:4] for r in repeated_passages.deduplicated(docs).collect()) == want
    assert repeated_passages.deduplicated(empty(spark)).count() == 0


def test_run_length_index(spark, docs):
    raw = [(i, (t or "").encode()) for i, t in TEXTS]
    seen = Counter(b[a : a + 400] for _, b in raw for a in range(len(b) - 399))
    want = Counter()
    for i, b in raw:
        gone = np.zeros(len(b), bool)
        for a in range(len(b) - 399):
            if seen[b[a : a + 400]] > 1:
                gone[a : a + 400] = True
        want[i, len(b), int(gone.sum()), np.frombuffer(b, np.uint8)[~gone].tobytes()] += 1
    got = Counter((r["doc_id"], r["n_bytes"], r["n_removed"], bytes(r["kept"])) for r in run_length_index.deduplicated(docs).collect())
    assert got == want


def test_run_length_index_takes_passages_by_bytes(spark):
    """Passages of 51 to 80 words in two documents each: those of 400 bytes go from both, shorter ones stay, and so do documents without any."""
    rng = np.random.default_rng(7)
    letters = lambda n: rng.integers(97, 123, n).astype(np.uint8).tobytes().decode()
    prose = lambda n: " ".join(letters(int(k)) for k in rng.integers(2, 9, n))
    rows, want = [(0, prose(300)), (1, prose(300))], {0: 0, 1: 0}
    for words in (51, 60, 70, 80):
        for size in (330, 399, 400, 401, 450):
            each, more = divmod(size - words + 1, words)
            passage = " ".join(letters(each + (i < more)) for i in range(words))
            assert len(passage) == size
            for space in " \n":
                want[len(rows)] = size if size >= 400 else 0
                rows.append((len(rows), prose(40) + space + passage + space + prose(40)))
    got = run_length_index.deduplicated(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r["doc_id"]: r["n_removed"] for r in got} == want


def test_suffix_order_and_statistics():
    rng = np.random.default_rng(1)
    text = np.concatenate([rng.integers(97, 99, 200), [255], np.full(60, 97), [255]]).astype(np.uint8)
    raw = text.tobytes()
    assert run_length_index.suffix_order(text).tolist() == sorted(range(len(raw)), key=lambda i: raw[i:])
    order = run_length_index.suffix_order(text)
    lcp = run_length_index.match_lengths(text, order[1:], order[:-1])
    want = np.zeros(len(raw), int)
    for k, m in enumerate(lcp):
        want[order[k]], want[order[k + 1]] = max(want[order[k]], m), max(want[order[k + 1]], m)
    assert run_length_index.RunLengthIndex(text).statistics().tolist() == want.tolist()


def test_bpe_equals_the_library(spark, docs):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(byte_bpe.vocabulary_path())
    coder = byte_bpe.Coder(byte_bpe.vocabulary_path())
    for text in ["", "aaaa aaaaaaa", "x<|endoftext|> y", "it's\n\n  12 ½é \x00", LONG]:
        ids = np.frombuffer(coder.encode([text])[0], "<u4").tolist()
        assert ids == t.encode(text, add_special_tokens=False).ids and coder.decode(coder.encode([text])) == [text]
    assert byte_bpe.round_trip(docs, byte_bpe.vocabulary_path()).where("decoded <> coalesce(row.text, '')").count() == 0


def test_decontaminate(spark, docs):
    bench = spark.createDataFrame([(1, " ".join(LONG.split()[50:64])), (2, "one two"), (3, None), (4, ""), (2, "one two")], "item_id long, text string")
    for block in (decontaminate.BLOCK_BYTES, 64):
        got = {r["row"]["doc_id"]: r for r in decontaminate.scan(docs, bench, ["doc_id"], block_bytes=block).collect()}
        assert got[0]["items"] == ["1"] and got[6]["items"] == ["2"] == got[7]["items"] and got[3]["spans"] == [] and got[0]["longest"] == 14
    assert decontaminate.scan(docs, bench.limit(0)).where("size(spans) > 0").count() == 0


def test_decontaminate_equals_brute_force(spark):
    rng = np.random.default_rng(4)
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    low = lambda t: "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")
    texts = [" ".join(f"{'Ab' if x else 'é'}{y}" for x, y in zip(rng.integers(0, 2, n), rng.integers(0, 3, n), strict=True)) for n in (0, 5, 9, 10, 40, 300, 300, 2000)] + [None, "", "-- ..", "ab0-é1"]
    texts += [texts[5], texts[5] + " x " + texts[5]]
    items = [("i1", texts[7][300:420]), ("i2", texts[5]), ("i3", "AB0 é1"), ("i4", None), (None, texts[4]), ("i5", texts[6][:60]), ("i1", "ab1 ab1"), ("i6", "never seen here")]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id string, text string")
    own, tests = [word.findall(low(t)) for t in texts], [(i, word.findall(low(t))) for i, t in items]
    for block in (decontaminate.BLOCK_BYTES, 400):
        for r in decontaminate.scan(docs, bench, ["doc_id"], block_bytes=block).collect():
            w = own[r["row"]["doc_id"]]
            hit, found = set(), set()
            for i, t in tests:
                size = min(10, len(t))
                for a in range(len(t) - size + 1) if size else ():
                    for p in range(len(w) - size + 1):
                        if w[p : p + size] == t[a : a + size]:
                            hit |= set(range(p, p + size))
                            found.add(i)
            assert r["n_words"] == len(w) and r["items"] == sorted(found - {None})
            assert {x for s in r["spans"] for x in range(s["start"], s["end"])} == hit
            for m in r["matches"]:
                t = {i: x for i, x in tests}[m["item_id"]] if m["item_id"] not in ("i1",) else None
                assert t is None or w[m["start"] : m["end"]] == t[m["item_start"] : m["item_start"] + m["end"] - m["start"]]
        got = {(r["item_id"], r["item_start"]): (r["n_words"], r["doc_id"], r["start"]) for r in decontaminate.longest_matches(docs, bench, block_bytes=block).collect()}
        for i, t in tests:
            for a in range(0, len(t), 7) if i in ("i2", "i3", "i5", "i6") else ():
                same = lambda w, p, t=t, a=a: next((k for k in range(len(t) - a) if p + k >= len(w) or w[p + k] != t[a + k]), len(t) - a)
                best = max((same(w, p) for w in own for p in range(len(w))), default=0)
                assert (got.get((i, a)) or (0,))[0] == best
                if best:
                    _, d, p = got[i, a]
                    assert same(own[d], p) == best


def test_patterns_and_field():
    spans = [s[:3] for s in pii.all_spans(["mail a.b@c.de, call +1 (234) 555-1234 or 10.0.0.1, 4111 1111 1111 1111"], pii.Field().fit(pii.labelled_table(60), rounds=20), pii.Features())[0]]
    assert {s[0] for s in spans} == {"email", "phone", "ip", "card"}
    assert pii.base_spans("9" * 20000 + " " + "." * 2000) == [] and pii.masked("ab cd", [("ip", 0, 2, True)]) == "[IP] cd"
    table = pii.labelled_table(60, seed=77)
    f, x = pii.Field().fit(pii.labelled_table(120), rounds=40), pii.Features()
    right = [pii.LABELS[a] == b for tokens, labels in table for a, b in zip(f.decode([x.of(tokens)])[0], labels, strict=True)]
    assert np.mean(right) > 0.95


def test_addresses_without_digit_or_at_sign():
    field = pii.Field().fit(pii.labelled_table())
    for mail in ("jane (at) example.com", "jane [at] example.org"):
        text = f"plain words, then {mail} and more"
        assert pii.all_spans([text], field, pii.Features())[0] == [("email", 18, 18 + len(mail), False)]
    assert pii.all_spans(["no address (at all) here."], field, pii.Features()) == [[]]


def test_chat_round_trip(spark):
    for text in ["", "\\", "</turn>", "\\\\</turn>\\", "### User: x", "\n</turn>\n", '### "a": b', "###"]:
        for role in ("user", "assistant", 'odd "role"\n', ""):
            formatted, s, e = chat_format.format_turn(role, text)
            assert [t[:2] for t in chat_format.parse(formatted + formatted)] == [(role, text)] * 2
    rows = spark.createDataFrame([(1, 0, "user", "hi"), (1, 1, "assistant", None), (1, 1, "assistant", "yo"), (None, None, None, None)], "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat_format.read_back(chat_format.format_turns(rows)).collect()}
    assert got[1]["n_turns"] == 3 and got[1]["loss_sha256"] == hashlib.sha256(b"yo").hexdigest() and None in got


def test_pivot_search(spark):
    rng = np.random.default_rng(3)
    rows = [(i, [float(x) for x in rng.normal(size=8).round(1)]) for i in range(120)] + [(200, None), (201, [1.0, None] * 4), (202, [float("nan")] * 8), (203, [1.0]), (50, [0.0] * 8)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {(r["query_id"], r["rank"]): (r["vec_id"], r["score"]) for r in pivot_search.top_k(df, df["vec_id"] == 0, query_block=1, row_block=16).collect()}
    v = {k: np.floor(256 * np.array(x)) for k, x in rows[:120]}
    scores = sorted([(-int(v[0] @ x), k) for k, x in v.items() if k], key=lambda t: t)[:5]
    assert [got[0, i + 1] for i in range(5)] == [(k, -s) for s, k in scores]


def test_toxicity(spark):
    rows = [(i, f"{'vile scum ' if i % 4 == 0 else ''}plain words number {i}") for i in range(400)] + [(900, None), (901, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(400)] + [(900, None)], "doc_id long, toxic int")
    got = {r["row"]["doc_id"]: r["score"] for r in toxicity.score(docs, toxicity.fit(docs, labels), ["doc_id"]).collect()}
    assert min(got[i] for i in range(0, 400, 4)) > 0.7 > max(got[i] for i in range(1, 400, 4)) and 0 <= got[900] == got[901] < 0.7
    none = toxicity.fit(docs, labels.limit(0))
    assert {r["score"] for r in toxicity.score(docs, none).collect()} == {0.0}


def test_block_max_is_exact(spark):
    rows = [(i, i % 2, np.unique(np.random.default_rng(i).integers(0, 40, 9)).astype(np.uint64)) for i in range(300)]
    rows = [(i, int(5 in t or y and i % 3 == 0), t.tobytes(), np.ones(len(t), np.int32).tobytes()) for i, y, t in rows]
    index = toxicity.Index(rows, {0: 900, 1: 300}, 512, 7)
    frequency = np.full(len(index.vocabulary), 10.0)
    index.finish(1000, frequency)
    terms = np.arange(len(index.vocabulary))
    if len(terms):
        w = np.ones(len(terms)) / len(terms) ** 0.5
        best, cosine = index.nearest(terms, w, np.array([0, len(terms)]))[0]
        whole = np.zeros(len(index.ids))
        for t, p in enumerate(index.postings):
            whole[p[0].astype(int)] += w[t] * p[1]
        assert np.allclose(np.sort(whole)[::-1][: len(cosine)], cosine)


def test_toxicity_is_a_cosine_over_all_terms(spark):
    """Cosines against brute force; every term counts, of whatever class, and no example leaves the index."""
    rng = np.random.default_rng(8)
    rows = [(i, " ".join([*(f"k{j}" for j in rng.integers(0, 60, 12)), *["scum"] * (i % 3 == 0), f"own{i}"])) for i in range(150)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    index = toxicity.fit(docs, spark.createDataFrame([(i, int(i % 3 == 0)) for i, _ in rows], "doc_id long, toxic int"), terms=20, k=4)
    held = {r["row"]["doc_id"] for r in toxicity.score(docs, index, ["doc_id"]).where(toxicity.held_out("row.doc_id")).collect()}
    assert held and set(index.ids.tolist()) == {i for i, _ in rows} - held

    def terms(t):
        return Counter(x for w in t.split() for x in [w, *((w[:n], n) for n in toxicity.STEMS if len(w) > n)])

    own = {i: terms(t) for i, t in rows}
    df = Counter(x for c in own.values() for x in c)
    y = {i: i % 3 == 0 for i in own}
    train = [i for i in own if i not in held]
    h = lambda a, n: -n * sum(q * np.log(q) for q in (a / n, 1 - a / n) if q > 0)
    n1 = sum(y[i] for i in train)

    def weight(x):
        a, b = (sum(x in own[i] for i in train if y[i] == c) for c in (True, False))
        gain = h(a + b, len(train)) - h(a, n1) - h(b, len(train) - n1) if a + b else 0.0
        return (np.log((1 + len(rows)) / (1 + df[x])) + 1) * (1 + gain)

    weights = {x: weight(x) for x in df}
    vector = {i: {x: (1 + np.log(n)) * weights[x] for x, n in c.items()} for i, c in own.items()}
    norm = {i: sum(v * v for v in c.values()) ** 0.5 for i, c in vector.items()}
    for r in toxicity.score(docs, index, ["doc_id"]).where(toxicity.held_out("row.doc_id")).collect():
        i = r["row"]["doc_id"]
        want = sorted((sum(v * vector[j].get(x, 0) for x, v in vector[i].items()) / norm[i] / norm[j] for j in train), reverse=True)[:4]
        assert np.allclose(r["cosines"], want, rtol=1e-4)


def test_licenses(spark):
    files = spark.createDataFrame([(1, "a/LICENSE", "Released under the MIT License."), (2, "a/b/x.py", "code"), (3, "a/y.py", "Licensed under the Apache License, Version 2.0.\nx"), (4, "z.py", None), (5, None, "")], "key long, path string, text string")
    own = license_scan.own_licenses(files, ["key", "path"]).select("row.key", "row.path", "own_license", "similarity")
    got = {r["key"]: r["license"] for r in license_scan.inherited(own).collect()}
    assert got == {1: "MIT", 2: "MIT", 3: "Apache-2.0", 4: None, 5: None}


def test_licenses_equal_brute_force(spark):
    """Lines, whole texts and windows against cosines taken from their definition; none that reaches the cut is passed over."""
    word = re.compile(r"[a-z0-9]+(?:[.-][a-z0-9]+)*")
    custom = {"Zebra-1.0": "Zebras may graze here freely, zebras only.", "Bare": "ok"}
    texts = ["MIT.", "Creative Commons Attribution 4.0, CC BY 4.0", "zebras graze freely", "ok", "nothing of the kind", "", None, "released under the mit license", "a.b-c .x- y", "Z" * 5000 + " ok\n" + "zebras may\n graze here " * 40, "All rights reserved.\nAll rights reserved."]
    files = spark.createDataFrame(list(enumerate(texts)), "key long, text string")
    for templates in (license_scan.TEMPLATES, custom):
        named = sorted(templates.items())
        split = [word.findall(t.lower()) for _, t in named]
        df = Counter(w for own in split for w in set(own))
        idf = lambda w, df=df, n=len(split): np.log((1 + n) / df.get(w, 1))

        def vector(words, idf=idf):
            v = {w: (1 + np.log(n)) * idf(w) for w, n in Counter(words).items()}
            return v, sum(x * x for x in v.values()) ** 0.5

        def cosine(words, t, split=split, vector=vector):
            (a, x), (b, y) = vector(words), vector(split[t])
            return sum(v * b.get(w, 0) for w, v in a.items()) / x / y if x else 0.0

        longest = max(map(len, split))
        for r in license_scan.own_licenses(files, None, templates).collect():
            own = word.findall((texts[r["row"]["key"]] or "").lower())
            lines = [word.findall(x) for x in (texts[r["row"]["key"]] or "").lower().split("\n")]
            parts = [(p, t) for p in [*lines, *([own] if len(own) <= 2 * longest else [])] for t in range(len(split))]
            for t, s in enumerate(split):
                last = len(own) - len(s)
                parts += [(own[a : a + len(s)], t) for a in {*range(0, last + 1, max(1, len(s) // 8)), last} if last >= 0]
            best = max((round(cosine(p, t), 9) for p, t in parts), default=0.0)
            assert (r["own_license"] is not None) == (best >= license_scan.LEAST) and (r["own_license"] is None or r["similarity"] == pytest.approx(best, abs=1e-8))
            if r["own_license"]:
                assert r["own_license"] in {named[t][0] for p, t in parts if round(cosine(p, t), 9) == best}


def test_license_inheritance(spark):
    own = [("a/LICENSE", "MIT", 0.9), ("a/COPYING", "ISC", 0.9), ("a/b/c/f", None, 0.0), ("a/b/NOTICE.txt", None, 0.0), ("LICENSE", "GPL-3.0", 1.0), ("z/f", None, 0.0), ("z/f", None, 0.0), ("a/d/licence", "BSD-2-Clause", 0.7), ("a/d/e/f", None, 0.0), ("a/d/g", "MIT", 0.8), (None, None, 0.0)]
    files = spark.createDataFrame([(i, *x) for i, x in enumerate(own)], "key long, path string, own_license string, similarity double")
    got = {r["key"]: (r["license"], r["inherited_from"]) for r in license_scan.inherited(files).collect()}
    assert {k: got[k] for k in (2, 3, 5, 6, 8, 9, 10)} == {2: ("ISC", "a"), 3: ("ISC", "a"), 5: ("GPL-3.0", ""), 6: ("GPL-3.0", ""), 8: ("BSD-2-Clause", "a/d"), 9: ("MIT", None), 10: (None, None)}
    assert license_scan.inherited(files.limit(0)).count() == 0 == license_scan.own_licenses(empty(spark)).count()


def test_license_headers_and_files(spark):
    import textwrap

    def wrapped(text, mark):
        return "Copyright 2020 Someone\n\n" + "\n".join(mark + x for x in textwrap.wrap(text, 60))

    forms = license_scan.FORMS
    want = {wrapped(forms[n][0], mark): n for n, mark in (("MIT", ""), ("BSD-2-Clause", "# "), ("BSD-3-Clause", " * "), ("GPL-2.0", "// "), ("GPL-3.0", "# "), ("LGPL-2.1", "// "), ("LGPL-3.0", ""), ("ISC", "-- "), ("Apache-2.0", "# "))}
    want |= {f"#!/bin/sh\n// SPDX-License-Identifier: {n}\nx = 1": n for n in forms}
    want |= {"# SPDX-License-Identifier: GPL-3.0-only": "GPL-3.0", "/* SPDX-License-Identifier: LGPL-2.1-or-later */": "LGPL-2.1"}
    want |= {"code words " * 300 + forms["GPL-2.0"][0] + " more code" * 300: "GPL-2.0", "a plain text of no licence": None}
    files = spark.createDataFrame(list(enumerate(want)), "key long, text string")
    got = {r["row"]["key"]: r["own_license"] for r in license_scan.own_licenses(files).collect()}
    assert got == dict(enumerate(want.values()))
