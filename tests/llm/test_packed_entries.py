"""Packed rows of op8 must not grow with the number of shards."""

import numpy as np

from tilereach.llm import suffix_dedup
from tilereach.llm.common import table


def test_ids_come_back_packed():
    ends = np.iinfo(np.int64)
    for ids in ([7], [1, 1, 2], [ends.min, -5, -5, 0, 300, 70_000, ends.max], list(range(0, 5000, 3))):
        ids = np.array(ids, np.int64)
        assert suffix_dedup.unpacked_ids(suffix_dedup.packed_ids(ids)).tolist() == ids.tolist()


def test_entries_do_not_grow_with_the_number_of_shards(spark, sf_dir):
    rows = table(spark, sf_dir, "documents").select("doc_id", "text").coalesce(1)
    size = lambda shards: suffix_dedup.entries(rows, shards).filter("told IS NULL").selectExpr("sum(octet_length(docs) + octet_length(packed))").first()[0]
    assert size(2000) < 2 * size(100)


def test_many_shards_change_no_removal(spark, sf_dir):
    documents = table(spark, sf_dir, "documents")
    few, many = (sorted(map(tuple, suffix_dedup.digests(suffix_dedup.removals(documents, n)).collect())) for n in (3, 700))
    assert few == many
