"""The joins of the fingerprints, and the part that SimHash has in the near-duplicate stage."""

from tilereach.llm import simhash
from tilereach.llm.common import cut_lineage


def test_probes_of_all_masks_are_not_broadcast(spark):
    prints = cut_lineage(spark.range(100).selectExpr("xxhash64(id) AS fingerprint"))
    plan = simhash.links(prints)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "BroadcastHashJoin" not in plan


def test_simhash_finds_near_copies_for_the_stage(spark, monkeypatch):
    long = [" ".join(f"w{(i * 37 + k) % 9973}" for i in range(400)) for k in (0, 5000)]
    texts = [*long, long[0] + " end", "another " + long[1], "a text of its own"]
    rows = spark.createDataFrame(list(enumerate(texts)), "text_key long, text string")
    prints = [simhash.fingerprint(t, simhash.STAGE_SHINGLE_WORDS, distinct=True) for t in texts]
    near = {(a, b) for a in range(5) for b in range(a + 1, 5) if (prints[a] ^ prints[b]).bit_count() <= simhash.RADIUS}
    assert {tuple(sorted(r)) for r in simhash.simhash_pairs(rows).collect()} == near == {(0, 2), (1, 3)}

    compared = []
    prove = simhash.prove
    monkeypatch.setattr(simhash, "prove", lambda sets, close, similarity: compared.append(close) or prove(sets, close, similarity))
    documents = rows.selectExpr("text_key AS doc_id", "text")
    assert sorted(r.doc_id for r in simhash.keep_one_of_each(documents).collect()) == [0, 1, 4]
    assert compared[0].count() == 2 and simhash.prove is not prove
    assert all(close.isEmpty() for close in compared[1:])
