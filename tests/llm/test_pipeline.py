"""The pipeline against brute force on a small corpus, personal data against the plain patterns, and empty tables."""

import hashlib
import re
import sys

import numpy as np
import pytest

import corpus_pipeline
from schema_digest.llm import byte_bpe, chat_format, decontaminate, pii, pivot_search, toxicity

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, row string, spans long, score double, gone_id long"
LONG = [f"l{i}" for i in range(110)]
ITEM = " ".join(f"item{i}" for i in range(14))
MAIL = "please write to a.b@c.de or call +1 (234) 555-1234 soon"


def corpus():
    rng = np.random.default_rng(5)
    rows = {i: " ".join(["vile scum"] * (i % 4 == 0) + [f"w{x}" for x in rng.integers(0, 400, 14)]) for i in range(300)}
    rows |= {1001: rows[1], 1002: " ".join(LONG), 1003: " ".join(LONG[:100] + [f"m{i}" for i in range(10)]), 1004: f"a text around {ITEM} and its end", 1005: MAIL, 1006: None, 1007: "", 1008: "", 1009: "vile scum " + rows[2]}
    return rows


@pytest.fixture(scope="module")
def sf_dir(spark, tmp_path_factory):
    folder, rows = str(tmp_path_factory.mktemp("sf")), corpus()
    spark.createDataFrame([(i, t, "en", "s", len(t or ""), "r", 1, 0.5, i) for i, t in rows.items()], SCHEMA).write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(300)], "doc_id long, toxic int").write.parquet(f"{folder}/labels.parquet")
    spark.createDataFrame([("q", ITEM), ("none", None)], "item_id string, text string").write.parquet(f"{folder}/benchmark.parquet")
    return folder


def test_pipeline_keeps_what_no_stage_rejects(spark, sf_dir):
    from tokenizers import Tokenizer

    rows = corpus()
    stay = {i: t or "" for i, t in rows.items() if "vile scum" not in (t or "") and i not in (1001, 1003, 1004)}
    stay[1005] = "please write to [EMAIL] or call [PHONE] soon"
    t = Tokenizer.from_file(byte_bpe.vocabulary_path())
    want = {i: hashlib.sha256(np.array(t.encode(x, add_special_tokens=False).ids, "<u4").tobytes()).hexdigest() for i, x in stay.items()}
    got = corpus_pipeline.run(spark, sf_dir).collect()
    assert len(got) == len(want) and {r["doc_id"]: r["ids_sha256"] for r in got} == want
    assert all(r["decoded_sha256"] == hashlib.sha256(stay[r["doc_id"]].encode()).hexdigest() for r in got)


def test_stages_keep_the_columns_and_take_empty_tables(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs.limit(0), sf_dir)
        assert out.count() == 0, name
        if (name, stage) != corpus_pipeline.STAGES[-1]:
            assert out.columns == docs.columns and out.dtypes == docs.dtypes, name


@pytest.mark.parametrize("stage", [toxicity.remove_toxic, pii.redact, byte_bpe.encode_documents])
def test_stages_with_models_give_memory_of_the_driver_back(spark, sf_dir, monkeypatch, stage):
    given = []
    monkeypatch.setattr(sys.modules[stage.__module__], "give_back", lambda: given.append(1), raising=False)
    stage(spark, spark.read.parquet(f"{sf_dir}/documents.parquet"), sf_dir)
    assert given


def test_stages_by_themselves(spark, sf_dir):
    rows = corpus()
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    stages = dict(corpus_pipeline.STAGES)
    left = lambda name: {r["doc_id"] for r in stages[name](spark, docs, sf_dir).select("doc_id").collect()}
    assert left("toxicity") == {i for i, t in rows.items() if "vile scum" not in (t or "")}
    # 1003 shares 96 of 116 shingles with 1002, and 1009 has two shingles more than the 10 of document 2
    assert left("near duplicates") == set(rows) - {1001, 1003, 1009}
    assert left("benchmark decontamination") == set(rows) - {1004}
    shown = {r["doc_id"]: r for r in stages["personal data"](spark, docs, sf_dir).collect()}
    assert set(shown) == set(rows) and all(shown[i]["text"] == (t or "") for i, t in rows.items() if i != 1005)
    assert shown[1005]["n_chars"] == len(shown[1005]["text"]) and shown[1005]["row"] == "r"


PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def plain(text):
    def fits(kind, s):
        digits = [int(c) for c in s if c in "0123456789"]
        if kind == "ip":
            return all(int(p) <= 255 for p in s.split("."))
        if kind == "card":
            twice = [d if i % 2 == 0 else sum(divmod(2 * d, 10)) for i, d in enumerate(reversed(digits))]
            return 12 <= len(digits) <= 19 and sum(twice) % 10 == 0
        return kind == "email" or 9 <= len(digits) <= 15

    return sorted((k, m.start(), m.end()) for k, p in PATTERNS.items() for m in re.finditer(p, text) if fits(k, m[0]))


def test_base_spans_equal_the_plain_patterns(spark):
    rng = np.random.default_rng(6)
    seen = set()
    for alphabet in ("0123456789.", "01@.a-% ", "+0123456789 ()-.", "0123456789 -", "0@.+٣é -1\n"):
        for n in (0, 1, 5, 30, 200):
            for _ in range(60):
                text = "".join(alphabet[i] for i in rng.integers(0, len(alphabet), n))
                want = plain(text)
                assert sorted(pii.base_spans(text)) == want, text
                seen |= {k for k, _, _ in want}
    assert seen == set(PATTERNS)
    for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("text").collect():
        assert sorted(pii.base_spans(r["text"] or "")) == plain(r["text"] or "")


def test_added_spans_leave_the_base_ones(spark):
    texts = [None, "", MAIL, MAIL, "write to joe (at) example.com or come by, " * 3, "x" * 30000 + " 10.0.0.1", "10.0.0.1,a@b.c"]
    docs = spark.createDataFrame([(i, t, "clash") for i, t in enumerate(texts)], "doc_id long, text string, spans string")
    got = {r["row"]["doc_id"]: r for r in pii.find(docs).collect()}
    for i, t in enumerate(texts):
        assert sorted((s["kind"], s["start"], s["end"]) for s in got[i]["spans"] if s["base"]) == plain(t or "")
        assert got[i]["row"]["spans"] == "clash"
    joined = pii.all_spans(["joe (at) example.com " * 3], pii.Field().fit(pii.labelled_table()), pii.Features())[0]
    assert [s[:3] for s in joined] == [("email", 0, 62)]  # without a word between them they are one span
    assert [s["kind"] for s in got[4]["spans"]] == ["email"] * 3 and not any(s["base"] for s in got[4]["spans"])


def test_empty_tables(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    items = spark.createDataFrame([], "item_id string, text string")
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    turns = spark.createDataFrame([], "conv_id long, turn long, role string, text string")
    vectors = spark.createDataFrame([], "vec_id long, embedding array<double>")
    assert pii.find(docs).count() == 0
    assert byte_bpe.round_trip(docs, byte_bpe.vocabulary_path()).count() == 0
    assert chat_format.read_back(chat_format.format_turns(turns)).count() == 0
    assert decontaminate.scan(docs, items).count() == 0 == decontaminate.longest_matches(docs, items).count()
    assert toxicity.score(docs, toxicity.fit(docs, labels)).count() == 0
    assert pivot_search.top_k(vectors, vectors["vec_id"] % 50 == 0).count() == 0


def test_long_words_are_not_stored():
    coder = byte_bpe.Coder(byte_bpe.vocabulary_path())
    text = "ab" * 400 + " short " + "ab" * 400
    assert coder.encode([text]) == coder.encode([text]) and coder.decode(coder.encode([text])) == [text]
    assert max(map(len, coder.seen)) <= max(byte_bpe.LONGEST, max(map(len, coder.special)))
