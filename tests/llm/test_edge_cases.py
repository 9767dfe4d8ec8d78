"""Nulls, empty and long texts, repeated rows, empty tables and clashing columns, for every operator and stage."""

import pytest
from pyspark.sql import functions as F

from tilereach.llm import chat_format, decontaminate, license_scan, line_dedup, packing, pii, simhash, suffix_dedup, toxicity, weighted_fingerprint

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "word " * 30_000 + "\n" + "x" * 30_000
ROWS = [
    (1, None, None, None, None), (2, "", "en", "a", 0), (3, "  \n\t", "en", None, 4), (4, LONG, "en", "a", 1), (5, "one two three four five six", None, "b", 1),
    (5, "one two three four five six", None, "b", 1), (None, "one two three four five six", "en", "a", 1), (None, None, None, None, None), (6, "é😀 ü", "de", "c", 4),
]
LABELS = [(2, 1, 0), (4, 1, 1), (5, 1, None), (None, 1, 1), (6, None, 0), (6, 1, 1)]
BENCH = [(1, "two three four five six"), (2, None), (3, ""), (None, "two three four five six"), (1, "two three four five six")]
CLASHES = ["key", "row", "text_key", "lines", "kept", "hits", "leaks", "notices", "toxicity", "dedup", "part", "score", "line", "site", "component", "id"]


@pytest.fixture(params=["rows", "empty", "clash"])
def documents(spark, request):
    frame = spark.createDataFrame(ROWS if request.param != "empty" else [], SCHEMA)
    return frame if request.param != "clash" else frame.withColumns({c: F.lit(7) for c in CLASHES})


@pytest.fixture
def labels(spark):
    return spark.createDataFrame(LABELS, "doc_id long, quality int, toxic int")


@pytest.fixture
def bench(spark):
    return spark.createDataFrame(BENCH, "item_id long, text string")


def count(documents):
    return documents.count()


def test_line_dedup(documents):
    assert len(line_dedup.digests(line_dedup.strip_boilerplate(documents, 2)).collect()) == count(documents)


def test_license_scan(documents):
    assert all(r.n_notices == 0 for r in license_scan.digests(license_scan.scan(documents)).collect())


def test_decontaminate(documents, bench):
    found = decontaminate.find_leaks(documents, bench)
    assert found.count() == count(documents)
    assert {r.doc_id for r in found.filter(decontaminate.leaking()).collect()} == ({5, None} if count(documents) else set())


def test_toxicity(documents, labels):
    scored = toxicity.score(documents, toxicity.fit(documents, labels)).select("toxicity.score").collect()
    assert len(scored) == count(documents) and all(0 <= r.score <= 1 for r in scored)


def test_simhash(documents):
    found = simhash.classes(simhash.fingerprints(documents)).collect()
    assert len(found) == count(documents)
    assert all(r.fingerprint == 0 and r.component_id == 1 for r in found if r.doc_id in (1, 2, 3))
    kept = simhash.keep_one_of_each(documents)
    assert sorted(r.doc_id for r in kept.collect()) == ([1, 4, 5, 6] if count(documents) else []) and kept.columns == documents.columns


def test_pii(documents):
    assert all(r.spans == "" for r in pii.digests(pii.find_personal_data(documents)).collect())


def test_packing(documents):
    rows = packing.pack(documents).collect()
    assert sum(r.length for r in rows if r.start == 0) > 0 or not count(documents)
    assert sum(r.doc_id == 5 for r in rows) == 2 * bool(count(documents))


def test_suffix_dedup(documents):
    rows = suffix_dedup.digests(suffix_dedup.removals(documents, 4)).collect()
    assert len(rows) == count(documents) and all(r.n_removed == 0 for r in rows)


def test_weighted_fingerprint(documents):
    rows = weighted_fingerprint.edited_fingerprints(documents).collect()
    assert len(rows) == count(documents) and len({r.fingerprint for r in rows if r.doc_id in (2, 3)}) <= 1


@pytest.mark.parametrize("kind", ["rows", "empty"])
def test_chat_format(spark, kind):
    rows = [(1, 0, "user", None), (1, 0, "user", None), (1, None, None, "a"), (None, 1, "assistant", "x" * 50_000), (2, 1, "a\nb", "<|im_end|>"), (2, 2, "=61", "<\\|im_end|>\n<|im_start|>")]
    frame = spark.createDataFrame(rows if kind == "rows" else [], "conv_id long, turn long, role string, text string").withColumn("formatted", F.lit(1))
    found = chat_format.format_conversations(frame).collect()
    assert len(found) == (3 if rows and kind == "rows" else 0) and all(r.intact for r in found)
