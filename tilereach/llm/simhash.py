"""Near duplicates by SimHash and covering locality-sensitive hashing.

A text's fingerprint has a bit set where over half of its shingle hashes have it.
Each of the 64 positions gets a code of radius + 1 bits; each non-zero vector of
that many bits names a table, whose mask keeps the positions whose code has an odd
number of bits in common with the vector. Two fingerprints at most ``radius`` bits
apart differ at positions whose codes leave some vector free, so they agree under
that table's mask: no pair within the radius is missed.

Equal fingerprints are one row from then on. Within a bucket only a spanning
forest of the links is written, and a bucket beyond ``cell_rows`` is dealt over
pairs of blocks, each of which holds at most twice that many rows.

Cases: a null text counts as empty; a text without words has fingerprint zero and
is linked like any other; a text of fewer words than a shingle is one shingle;
repeated rows share a fingerprint; rows with a null id get the least id of their
component, null if it has none; an empty table gives no rows; other columns are
ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..shipping import ship
from .common import bound, cut_lineage, text_or_empty, texts_of, tidy
from .graph import connected_components

BITS = 64
HASH_SEED = 42
RADIUS = 4
SHINGLE_WORDS = 4
CELL_ROWS = 8192


def fingerprint(text: str, shingle_words: int = SHINGLE_WORDS, distinct: bool = False) -> int:
    """The bits that over half of the shingle hashes have; with ``distinct`` each shingle counts once."""
    words = text.encode("utf-8", "replace").lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    lengths = np.fromiter(map(len, words), np.int64, len(words))
    ends = np.cumsum(lengths + 1) - 1
    starts = ends - lengths
    last = max(len(words) - shingle_words + 1, 1)
    upto = ends[min(shingle_words, len(words)) - 1 :]
    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(joined[a:b], HASH_SEED) for a, b in zip(starts[:last].tolist(), upto.tolist(), strict=True)], dtype="<u8")
    if distinct:
        hashes = np.unique(hashes)
    counts = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * counts > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(documents: DataFrame, shingle_words: int = SHINGLE_WORDS, distinct: bool = False) -> DataFrame:
    """doc_id and its fingerprint as a signed long."""

    ship(documents.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.array([fingerprint(t, shingle_words, distinct) for t in texts_of(batch.column(1))], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found.view(np.int64), pa.int64())], ["doc_id", "fingerprint"])

    return documents.select(F.col("doc_id").cast("long"), text_or_empty().alias("text")).mapInArrow(tidy(run), "doc_id bigint, fingerprint bigint")


def covering_masks(radius: int = RADIUS) -> list[int]:
    """2^(radius+1) - 1 masks as signed longs; codes go round the non-zero vectors, so each mask keeps about half the bits."""
    vectors = range(1, 1 << (radius + 1))
    codes = [1 + position % len(vectors) for position in range(BITS)]
    masks = [sum(1 << p for p, code in enumerate(codes) if (code & v).bit_count() % 2) for v in vectors]
    return [m - (1 << 64) if m >> 63 else m for m in masks]


def spanning_links(prints: np.ndarray, radius: int) -> tuple[list[int], list[int]]:
    """A forest of the links among distinct fingerprints, breadth first; few steps where most are near each other.

    Bits are counted without a sign: np.bitwise_count takes the absolute value of a signed number.
    """
    left, one, two = prints.view(np.uint64), [], []
    while len(left):
        frontier, left = [left[0]], left[1:]
        while frontier and len(left):
            node = frontier.pop()
            near = np.bitwise_count(left ^ node) <= radius
            if near.any():
                reached = left[near]
                left = left[~near]
                one += [node] * len(reached)
                two += reached.tolist()
                frontier += list(reached)
    return tuple(np.array(ends, np.uint64).view(np.int64).tolist() for ends in (one, two))


def links(prints: DataFrame, radius: int = RADIUS, cell_rows: int = CELL_ROWS) -> DataFrame:
    """(src, dst): links whose components are those of all pairs within the radius; ``prints`` holds distinct fingerprints."""
    tables = F.array(*(F.struct(F.lit(i).alias("mask"), F.col("fingerprint").bitwiseAND(F.lit(m)).alias("key")) for i, m in enumerate(covering_masks(radius))))
    # A number of partitions that stays: rows are few and small here, and many after the masks. Spark expects as
    # many bytes after the masks as before them, so it would broadcast them.
    parts = int(prints.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    probes = prints.repartition(parts, "fingerprint").select("fingerprint", F.explode(tables).alias("t")).select("fingerprint", "t.mask", "t.key")
    sizes = probes.groupBy("mask", "key").agg(F.count("*").alias("n")).filter("n > 1")
    blocks = F.ceil(F.col("n") / cell_rows).cast("int")
    own = F.pmod(F.xxhash64("fingerprint"), F.col("blocks")).cast("int")
    cells = (
        probes.join(sizes.hint("merge"), ["mask", "key"]).withColumn("blocks", blocks).withColumn("own", own)
        .select("fingerprint", "mask", "key", "own", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
        .select("fingerprint", F.xxhash64("mask", "key", F.least("own", "other"), F.greatest("own", "other")).alias("cell"))
    )

    ship(prints.sparkSession)

    def run(cell: pa.Table) -> pa.Table:
        own = np.unique(cell.column("fingerprint").to_numpy())
        one, two = spanning_links(own, radius)
        return pa.table({"src": pa.array(one, pa.int64()), "dst": pa.array(two, pa.int64())})

    return cells.groupBy("cell").applyInArrow(run, "src bigint, dst bigint").distinct()


def classes(prints: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(doc_id, fingerprint, component_id) of rows (doc_id, fingerprint)."""
    prints = cut_lineage(prints)
    distinct = prints.groupBy("fingerprint").agg(F.min("doc_id").alias("least_id"))
    found = connected_components(links(distinct.select("fingerprint"), radius))
    named = distinct.join(found.withColumnRenamed("node", "fingerprint"), "fingerprint", "left").withColumn("component", F.coalesce("component", "fingerprint"))
    least = named.groupBy("component").agg(F.min("least_id").alias("component_id"))
    return prints.join(named.join(least, "component").select("fingerprint", "component_id"), "fingerprint").select("doc_id", "fingerprint", "component_id")


def hexadecimal(column: str = "fingerprint") -> Column:
    return F.lower(F.lpad(F.hex(column), 16, "0"))


# The document-level stage: every pair of texts with a similarity of 0.8 or more on five-word shingles.

STAGE_SHINGLE_WORDS = 5
STAGE_SIMILARITY = 0.8
#: So many shingles must be shared by the beginnings of two sets, which are longer by as many less one.
SHARED = 32
#: Shingles in this many texts of one in SAMPLED come last in the order; how many are looked up at most.
SAMPLED, FREQUENT, MOST_FREQUENT = 16, 8, 100_000
#: Times that texts are compared with one hub before pairs are; the first time along with the links of SimHash.
HUB_ROUNDS = 2
#: Rows of two numbers that are sent to every executor at most.
BROADCAST_ROWS = 1_000_000


def shingle_set(text: str | Column, words: int = STAGE_SHINGLE_WORDS) -> Column:
    """Hashes of the distinct word shingles; fewer words than that are one shingle, and no words are the shingle 0."""
    split = F.transform(F.filter(F.split(F.lower(text), r"\s+"), lambda w: w != ""), lambda w: F.xxhash64(w))

    def shingles(h: Column) -> Column:
        whole = F.transform(h, lambda x, i: F.xxhash64(x, *(F.get(h, i + j) for j in range(1, words))))
        return F.array_distinct(F.slice(whole, 1, F.greatest(F.size(h) - (words - 1), F.lit(1))))

    return bound(split, lambda h: F.when(F.size(h) == 0, F.array(F.lit(0).cast("long"))).otherwise(shingles(h)))


def near_duplicates(documents: DataFrame, similarity: float = STAGE_SIMILARITY) -> DataFrame:
    """(text_key, component): texts linked by shingle similarity of at least ``similarity``, as hashes of texts.

    SimHash comes first: texts whose fingerprints link are compared by their sets, and those that are alike are
    linked. Fingerprints of alike texts may lie farther apart than the radius, and a forest of links leads through
    unlike texts too, so an exact search goes on among texts that are not linked by then. Three bounds, none of which loses a link, leave few texts and pairs. Two alike sets share the
    least ``SHARED`` of their common shingles, in any one order, within their beginnings, so only
    texts whose beginnings hold that many shingles of other texts go on. Of their whole sets the
    shingles that no other of them has are counted and dropped: they are common to no pair. What
    is left is ordered by rarity, and alike sets meet in a rare one. Texts that meet are first
    compared with the one of fewest shingles of its own; of texts still in unlike components every
    pair that the counts allow is proven.
    """
    texts = _one_of_each_text(documents.select(F.col("doc_id").cast("long").alias("id"), text_or_empty().alias("text")).withColumn("text_key", F.xxhash64("text")))
    sets = shared_sets(texts, candidates(beginnings(texts, frequent_shingles(texts), similarity)), similarity)
    rows = cut_lineage(rare_shingles(sets, similarity))
    proven, found = None, None
    for _ in range(HUB_ROUNDS):
        close = hub_pairs(_named(rows, found), similarity, proven is None)
        if proven is None:
            # Compared in one step, since every step costs the driver plans.
            close = simhash_pairs(texts.join(if_small(sets.select("text_key")), "text_key", "left_semi")).unionByName(close).select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct()
        more = prove(sets, close, similarity)
        proven = more if proven is None else cut_lineage(proven.unionByName(more))
        found = connected_components(proven)
    proven = proven.unionByName(prove(sets, unlike_pairs(_named(rows, found), similarity), similarity))
    return connected_components(proven).withColumnRenamed("node", "text_key")


def simhash_pairs(texts: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(src, dst) of texts (text_key, text) whose fingerprints link: each with one of the same fingerprint, and those along the links of unlike ones."""
    prints = cut_lineage(fingerprints(texts.select(F.col("text_key").alias("doc_id"), "text"), STAGE_SHINGLE_WORDS, distinct=True))
    first = cut_lineage(prints.groupBy("fingerprint").agg(F.min("doc_id").alias("text_key")))
    equal = prints.join(first, "fingerprint").filter("doc_id <> text_key").select(F.col("text_key").alias("src"), F.col("doc_id").alias("dst"))
    one, two = (first.select(F.col("fingerprint").alias(end), F.col("text_key").alias(f"{end}_text")) for end in ("src", "dst"))
    unlike = links(first.select("fingerprint"), radius).join(one, "src").join(two, "dst")
    return equal.unionByName(unlike.select(F.col("src_text").alias("src"), F.col("dst_text").alias("dst")))


def _one_of_each_text(texts: DataFrame) -> DataFrame:
    """(text_key, text) without rows of a text that a lesser id has; texts stay where they lie."""
    ids = texts.groupBy("text_key", "id").agg(F.lit(1).alias("one"))
    least = texts.groupBy("text_key").agg(F.min("id").alias("least"), F.count_distinct(F.coalesce("id", F.lit(-1))).alias("n")).filter("n > 1 AND least IS NOT NULL")
    copies = cut_lineage(ids.join(least, "text_key").filter("id IS NULL OR id > least").select("text_key", "id"))
    return texts.join(small := if_small(copies), _same(texts, small), "left_anti").select("text_key", "text")


def frequent_shingles(texts: DataFrame) -> np.ndarray:
    """Shingles of many texts, by a sample. They only move to the end of the order, which is free: no pair depends on them."""
    some = texts.filter(F.pmod("text_key", F.lit(SAMPLED)) == 0).select(F.explode(shingle_set(F.col("text"))).alias("token"))
    rows = some.groupBy("token").agg(F.count("*").alias("n")).filter(F.col("n") >= FREQUENT).orderBy(F.desc("n"), "token").limit(MOST_FREQUENT).select("token").collect()
    return np.sort(np.array([r[0] for r in rows], np.int64))


def beginnings(texts: DataFrame, frequent: np.ndarray, similarity: float = STAGE_SIMILARITY) -> DataFrame:
    """(token, text_key, need): the beginning of each text's shingle set, frequent ones last, else by hash.

    Frequent shingles are known to be shared, so they lower the need instead of being rows, and no
    token has very many rows. A text whose need they fill alone has a row of its own besides.
    """
    sent = texts.sparkSession.sparkContext.broadcast(frequent)
    ship(texts.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = sent.value
        for batch in batches:
            sets = batch.column(1)
            sizes = np.diff(sets.offsets.to_numpy())
            tokens, owner = sets.flatten().to_numpy(), np.repeat(np.arange(len(sizes)), sizes)
            at = np.minimum(np.searchsorted(known, tokens), max(len(known) - 1, 0))
            late = known[at] == tokens if len(known) else np.zeros(len(tokens), bool)
            order = np.lexsort((tokens, late, owner))
            rank = np.arange(len(tokens)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
            least = least_common(sizes, similarity)
            taken = order[rank < np.repeat(sizes - least + SHARED, sizes)]
            need = np.minimum(least, SHARED) - np.bincount(owner[taken][late[taken]], minlength=len(sizes))
            keys, rows = batch.column(0).to_numpy(), taken[~late[taken]]
            sure = np.flatnonzero(need <= 0)
            own = np.concatenate([owner[rows], sure])
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([tokens[rows], keys[sure]])), pa.array(keys[own]), pa.array(need[own].astype(np.int32))], ["token", "text_key", "need"])

    return texts.select("text_key", shingle_set(F.col("text")).alias("shingles")).mapInArrow(tidy(run), "token bigint, text_key bigint, need int")


def candidates(begun: DataFrame) -> DataFrame:
    """text_key of the texts whose beginnings hold as many shingles of other texts as they need."""
    shared = begun.withColumn("n", F.count("*").over(Window.partitionBy("token"))).filter("n > 1 OR need <= 0")
    return cut_lineage(shared.groupBy("text_key").agg(F.count(F.when(F.col("n") > 1, 1)).alias("n"), F.min("need").alias("need")).filter("n >= need").select("text_key"))


def shared_sets(texts: DataFrame, chosen: DataFrame, similarity: float) -> DataFrame:
    """(text_key, size, s, tokens): how many shingles a set has, how many others have too, and these, rare ones first."""
    whole = cut_lineage(texts.join(if_small(chosen), "text_key", "left_semi").select("text_key", shingle_set(F.col("text")).alias("tokens")))
    rows = whole.select("text_key", F.size("tokens").alias("size"), F.explode("tokens").alias("token"))
    often = rows.groupBy("token").agg(F.count("*").alias("n")).filter("n > 1")
    ranked = rows.join(often, "token").groupBy("text_key", "size").agg(F.sort_array(F.collect_list(F.struct("n", "token"))).alias("ranked"))
    enough = ranked.withColumn("s", F.size("ranked")).filter(F.col("s") >= F.ceil(similarity * F.col("size") - 1e-9))
    return cut_lineage(enough.select("text_key", "size", "s", F.col("ranked.token").alias("tokens")))


def rare_shingles(sets: DataFrame, similarity: float) -> DataFrame:
    """(token, text_key, size, s, indexed): the rare shingles in which alike sets meet; with a set that is no larger, in an indexed one of that."""
    fewest = F.ceil(similarity * F.col("size") - 1e-9)
    with_larger = F.ceil(2 * similarity / (1 + similarity) * F.col("size") - 1e-9)
    # Shingles of one text alone would come first in the order, so they are counted off.
    placed = sets.select("text_key", "size", "s", F.posexplode(F.slice("tokens", F.lit(1), (F.col("s") - fewest + 1).cast("int"))).alias("at", "token"), with_larger.alias("with_larger"))
    return placed.select("token", "text_key", "size", "s", (F.col("at") <= F.col("s") - F.col("with_larger")).alias("indexed"))


def least_common(size: np.ndarray, similarity: float) -> np.ndarray:
    """The least number of shingles in common with any set that is alike enough."""
    return np.ceil(similarity * size - 1e-9).astype(np.int64)


def _named(rows: DataFrame, found: DataFrame | None) -> DataFrame:
    """The rows with their component."""
    if found is None:
        return rows.withColumn("component", F.col("text_key"))
    return rows.join(found.withColumnRenamed("node", "text_key"), "text_key", "left").withColumn("component", F.coalesce("component", "text_key"))


def hub_pairs(rows: DataFrame, similarity: float, first: bool) -> DataFrame:
    """(src, dst): each text with the one hub that it meets most often and may be like.

    The hub of a shingle is the text with the least share of shingles of its own; after the ``first``
    round it is one outside that text's component.
    """
    rows = rows if first else cut_lineage(rows)  # at first they are written as they are
    clean = F.struct((F.col("s") / F.col("size")).alias("clean"), "text_key", "size", "s", "component")
    ends = rows.groupBy("token").agg(F.min("component").alias("least"), F.max("component").alias("most"), F.max(clean).alias("hub"), F.min_by(clean, "component").alias("low"), F.max_by(clean, "component").alias("high"))
    hub = F.col("hub") if first else F.when(F.col("hub.component") == F.col("least"), F.col("high")).otherwise(F.col("low"))
    hubs = ends.filter("least < most").select("token", hub.alias("hub"))
    met = rows.join(hubs, "token").filter("text_key <> hub.text_key AND component <> hub.component").filter(_may_be_alike(F.col("size"), F.col("s"), F.col("hub.size"), F.col("hub.s"), similarity))
    held = met.groupBy("text_key", F.col("hub.text_key").alias("hub")).agg(F.count("*").alias("n"))
    return held.groupBy("text_key").agg(F.max(F.struct("n", "hub")).alias("best")).select(F.col("best.hub").alias("src"), F.col("text_key").alias("dst"))


def unlike_pairs(rows: DataFrame, similarity: float) -> DataFrame:
    """(src, dst) of unlike components that meet and that the counts allow to be alike."""
    rows = cut_lineage(rows)
    smaller, larger = (rows.select("token", "indexed", *(F.col(c).alias(f"{c}_{x}") for c in ("text_key", "size", "s", "component"))) for x in "ab")
    ordered = (F.col("size_a") < F.col("size_b")) | (F.col("size_a") == F.col("size_b")) & (F.col("text_key_a") < F.col("text_key_b"))
    met = smaller.filter("indexed").drop("indexed").join(larger.drop("indexed"), "token").filter(ordered & (F.col("component_a") != F.col("component_b")))
    met = met.filter(_may_be_alike(F.col("size_a"), F.col("s_a"), F.col("size_b"), F.col("s_b"), similarity))
    return met.select(F.col("text_key_a").alias("src"), F.col("text_key_b").alias("dst")).distinct()


def _may_be_alike(a: Column, s_a: Column, b: Column, s_b: Column, similarity: float) -> Column:
    """Sets of a and b shingles, s of which others have; false only where the similarity is out of reach."""
    return (F.least(a, b) >= similarity * F.greatest(a, b) - 1e-9) & (F.least(s_a, s_b) >= similarity / (1 + similarity) * (a + b) - 1e-9)


def prove(sets: DataFrame, close: DataFrame, similarity: float) -> DataFrame:
    """The links (src, dst) whose shingle sets are alike enough."""
    close = cut_lineage(close)
    one = sets.select(F.col("text_key").alias("src"), F.col("size").alias("size_a"), F.col("tokens").alias("a"))
    two = sets.select(F.col("text_key").alias("dst"), F.col("size").alias("size_b"), F.col("tokens").alias("b"))
    both = close.join(one, "src").join(two, "dst").withColumn("common", F.size(F.array_intersect("a", "b")))
    return cut_lineage(both.filter(F.col("common") >= similarity * (F.col("size_a") + F.col("size_b") - F.col("common")) - 1e-9).select("src", "dst"))


def keep_one_of_each(documents: DataFrame, similarity: float = STAGE_SIMILARITY) -> DataFrame:
    """The rows of ``documents`` with the least id of each class; exact copies and proven near copies are one class."""
    keyed = documents.select(F.struct("*").alias("row"), F.col("doc_id").cast("long").alias("id"), F.xxhash64(text_or_empty()).alias("text_key"))
    found = near_duplicates(documents, similarity)
    rows = cut_lineage(keyed.groupBy("text_key", "id").agg(F.count("*").alias("n")))
    first = rows.groupBy("text_key").agg(F.min("id").alias("id")).join(found, "text_key", "left").withColumn("component", F.coalesce("component", "text_key"))
    kept = first.groupBy("component").agg(F.min(F.struct(F.col("id").isNull().alias("no_id"), "id", "text_key")).alias("k")).select("k.text_key", F.col("k.id").alias("id"), F.lit(True).alias("stays"))
    judged = cut_lineage(rows.join(kept, _same(rows, kept), "left").select(rows["text_key"], rows["id"], "n", F.coalesce("stays", F.lit(False)).alias("stays")))
    # Texts stay where they lie: only the ids of rows that go, and of repeated rows, are compared with them.
    gone = cut_lineage(judged.filter("NOT stays OR n > 1").select("text_key", "id"))
    repeated = cut_lineage(judged.filter("stays AND n > 1").select("text_key", "id"))
    single = keyed.join(small := if_small(gone), _same(keyed, small), "left_anti")
    again = keyed.join(small := if_small(repeated), _same(keyed, small), "left_semi").withColumn("nth", F.row_number().over(Window.partitionBy("text_key", "id").orderBy(F.lit(1)))).filter("nth = 1").drop("nth")
    return single.unionByName(again).select("row.*")


def _same(one: DataFrame, two: DataFrame) -> Column:
    return (one["text_key"] == two["text_key"]) & one["id"].eqNullSafe(two["id"])


def if_small(frame: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """A written table, to be broadcast if it has few rows; Spark chooses the join otherwise."""
    return F.broadcast(frame) if frame.count() <= rows else frame
