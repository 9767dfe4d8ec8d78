"""op8 compares only spans that share more than their anchor with another document."""

import random

from tilereach.llm import suffix_dedup


def random_text(rng, size):
    return "".join(rng.choices("abcdefghijklmnopqrstuvwxyz ", k=size))


def anchored(rng, around, tries=2000):
    """A phrase of 16 letters that is an anchor between each of these beginnings and ends."""
    for _ in range(tries):
        phrase = random_text(rng, suffix_dedup.GRAM)
        if all(len(a) in suffix_dedup.spans(suffix_dedup._bytes(a + phrase + b))[2] for a, b in around):
            return phrase
    raise AssertionError("no phrase found")


def compared(spark, texts):
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    judged = suffix_dedup.judge_shard(suffix_dedup.entries(rows, 1).toArrow()).to_pylist()
    return {r["doc_id"]: len(r["inner"]) // 6 for r in judged if r["inner"]}


def test_an_anchor_alone_is_not_compared(spark):
    """Every span with a gram of another document was sent whole, so the bytes sent grew with the number of phrases that texts have in common."""
    rng = random.Random(5)
    around = [(random_text(rng, 60), random_text(rng, 60)) for _ in range(5)]
    phrase = anchored(rng, around)
    assert compared(spark, [a + phrase + b for a, b in around]) == {}


def test_either_side_is_enough(spark):
    """Half of the rest on one side may be a shared window; one byte less can not."""
    rng, side = random.Random(6), suffix_dedup.SIDE
    a, b = random_text(rng, 60), random_text(rng, 60)
    rest = [(random_text(rng, 60 - side), random_text(rng, 60)) for _ in range(2)]
    around = [(a, b), (rest[0][0] + a[-side:], rest[0][1]), (random_text(rng, 60), b[:side] + rest[1][0]), (random_text(rng, 61 - side) + a[1 - side :], b[: side - 1] + random_text(rng, 60))]
    # The bytes next to what is shared differ.
    around[3] = (around[3][0][: 61 - side - 1] + ("x" if a[-side] != "x" else "y") + a[1 - side :], b[: side - 1] + ("x" if b[side - 1] != "x" else "y") + around[3][1][side:])
    phrase = anchored(rng, around)
    found = compared(spark, [x + phrase + y for x, y in around])
    assert found.keys() == {0, 1, 2}


def test_a_window_that_spans_share_in_part_is_removed(spark):
    """Spans that differ at both ends and have just one window in common, at each place of the anchor in it."""
    rng = random.Random(7)
    texts, expected = [], []
    for _ in range(40):
        window = random_text(rng, suffix_dedup.LENGTH)
        for n in range(2):
            before, after = random_text(rng, 30) + "xy"[n], "yx"[n] + random_text(rng, 30)
            texts.append(before + window + after)
            expected.append([(len(before), len(before) + suffix_dedup.LENGTH)] if n else [])
    rows = suffix_dedup.removals(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), 3).orderBy("doc_id").collect()
    assert [[(r.start, r.end) for r in row.removed] for row in rows] == expected
