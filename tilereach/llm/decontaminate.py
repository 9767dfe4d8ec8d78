"""Benchmark decontamination by greedy string tiling.

Texts and benchmark items are word sequences. Windows of ``least_match`` words that a
text shares with an item are the seeds, found by a Karp-Rabin hash and proved word by
word; seeds in a row on one diagonal form a match. The longest match is marked first,
then the longest of what is left unmarked, until none of ``least_match`` words
remains; so passages are found in any order. An item leaks into a text when its
marked words reach ``least_coverage`` of it.

The items are read in blocks of at most ``BLOCK_CHARS`` characters, each broadcast and
compared with all texts in one scan; results are written between blocks, so that one block
is held at a time, however large the benchmark.

Cases: a null text or item counts as empty, and an empty item is in no text; items of fewer
words than a match are matched whole; a text that repeats a passage is credited once; ties go to the
earlier place in the item, then in the text; repeated items are reported each;
texts are read whole; an empty table gives no rows; other columns pass through, but one named like the result.
"""

from __future__ import annotations

import heapq
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..shipping import ship
from .common import cut_lineage, text_or_empty, texts_of, tidy

LEAST_MATCH = 5
LEAST_COVERAGE = 0.5
BLOCK_CHARS = 20_000_000
WORD = re.compile(r"\w+")
BASE = np.uint64(0x9E3779B97F4A7C15)


def words(text: str) -> list[str]:
    return WORD.findall(text.lower())


def rolling_hashes(ids: np.ndarray, length: int) -> np.ndarray:
    """Karp-Rabin hashes of all windows, modulo 2^64."""
    if len(ids) < length:
        return np.zeros(0, np.uint64)
    found = np.zeros(len(ids) - length + 1, np.uint64)
    for j in range(length):
        found = found * BASE + ids[j : len(ids) - length + 1 + j]
    return found


def tile(text: np.ndarray, item: np.ndarray, pairs: list[tuple[int, int]], least: int) -> list[tuple[int, int, int]]:
    """Non-overlapping tiles (place in text, place in item, length), longest first, from seed pairs (text, item)."""
    heap: list[tuple[int, int, int]] = []
    end: dict[int, int] = {}
    for i, j in sorted(pairs):
        if i < end.get(i - j, -1):
            continue
        length = least
        while i + length < len(text) and j + length < len(item) and text[i + length] == item[j + length]:
            length += 1
        end[i - j] = i + length - least + 1
        heap.append((-length, j, i))
    heapq.heapify(heap)
    used_text, used_item, tiles = np.zeros(len(text), bool), np.zeros(len(item), bool), []
    while heap:
        length, j, i = heapq.heappop(heap)
        free = ~(used_text[i : i - length] | used_item[j : j - length])
        if free.all():
            used_text[i : i - length] = used_item[j : j - length] = True
            tiles.append((i, j, -length))
            continue
        edges = np.flatnonzero(np.diff(np.concatenate([[0], free.view(np.int8), [0]])))
        for a, b in zip(edges[::2].tolist(), edges[1::2].tolist(), strict=True):
            if b - a >= least:
                heapq.heappush(heap, (a - b, j + a, i + a))
    return tiles


class Benchmark:
    """Items as word ids, and their seeds in order of hash: one index for each length of a seed, as items of fewer words than a match are matched whole."""

    def __init__(self, items: list[tuple[int, str]], least_match: int):
        self.ids: dict[str, int] = {}
        self.items = [(item_id, np.array([self.ids.setdefault(w, len(self.ids) + 1) for w in words(text)], np.uint64)) for item_id, text in items]
        self.seeds = {}
        for length in sorted({min(least_match, len(ids)) for _, ids in self.items} - {0}):
            own = [i for i, (_, ids) in enumerate(self.items) if min(least_match, len(ids)) == length]
            hashes = [rolling_hashes(self.items[i][1], length) for i in own]
            every = np.concatenate(hashes)
            order = np.argsort(every, kind="stable")
            owner, place = np.repeat(own, [len(h) for h in hashes]), np.concatenate([np.arange(len(h)) for h in hashes])
            self.seeds[length] = every[order], owner[order], place[order]

    def leaks(self, text: str) -> list[tuple[int, int, int, list[int]]]:
        """(item, marked words, words, tiles as place and length in the text) of every item with a tile."""
        get = self.ids.get
        ids = np.array([get(w, 0) for w in words(text)], np.uint64)
        known = np.concatenate([[0], np.cumsum(ids > 0)])
        found = []
        for length, index in self.seeds.items():
            whole = np.flatnonzero(known[length:] - known[:-length] == length) if len(ids) >= length else []
            if len(whole):
                found += self._tiled(ids, whole, length, *index)
        return found

    def _tiled(self, ids: np.ndarray, whole: np.ndarray, length: int, every: np.ndarray, owner: np.ndarray, place: np.ndarray) -> list[tuple[int, int, int, list[int]]]:
        hashes = rolling_hashes(ids, length)[whole]
        low = np.searchsorted(every, hashes)
        hit = np.flatnonzero(every[np.minimum(low, len(every) - 1)] == hashes)
        if not len(hit):
            return []
        high = np.searchsorted(every, hashes[hit], side="right")
        pairs: dict[int, list[tuple[int, int]]] = {}
        for i, a, b in zip(whole[hit].tolist(), low[hit].tolist(), high.tolist(), strict=True):
            for o, j in zip(owner[a:b].tolist(), place[a:b].tolist(), strict=True):
                if (ids[i : i + length] == self.items[o][1][j : j + length]).all():
                    pairs.setdefault(o, []).append((i, j))
        found = []
        for o, seeds in sorted(pairs.items()):
            item_id, item = self.items[o]
            tiles = tile(ids, item, seeds, length)
            found.append((item_id, sum(n for _, _, n in tiles), len(item), [x for i, _, n in sorted(tiles) for x in (i, n)]))
        return found


LEAK = T.ArrayType(T.StructType().add("item_id", T.LongType()).add("marked", T.LongType()).add("item_words", T.LongType()).add("tiles", T.ArrayType(T.LongType())))


def _blocks(benchmark: DataFrame) -> Iterator[list[tuple[int, str]]]:
    # One block of at most BLOCK_CHARS characters, or one item, is at the driver at a time.
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), text_or_empty().alias("text"))
    chars = items.agg(F.sum(F.length("text"))).first()[0] or 0
    count = 1 + chars // BLOCK_CHARS
    for b in range(count):
        yield sorted(((r["item_id"], r["text"]) for r in items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(count)) == b).collect()), key=lambda x: (x[0] is None, x[0], x[1]))


def find_leaks(documents: DataFrame, benchmark: DataFrame, least_match: int = LEAST_MATCH) -> DataFrame:
    """Every column of ``documents`` and ``leaks``, one entry for each item with a tile."""
    documents = documents.drop("leaks")
    ship(documents.sparkSession)
    found = documents.withColumn("text", F.col("text").cast("string")).select(F.struct("*").alias("row"), F.array().cast(LEAK).alias("leaks"))  # the text goes over once
    schema = found.schema
    shared = None
    for items in _blocks(benchmark):
        if shared is not None:
            found = cut_lineage(found)
            shared.unpersist()
        shared = documents.sparkSession.sparkContext.broadcast(Benchmark(items, least_match))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            kind = None
            for batch in batches:
                kind = kind or batch.schema.field("leaks").type
                more = [shared.value.leaks(text) for text in texts_of(batch.column(0).field("text"))]
                leaks = [[*before, *({"item_id": a, "marked": b, "item_words": c, "tiles": d} for a, b, c, d in new)] for before, new in zip(batch.column(1).to_pylist(), more, strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(leaks, kind)], ["row", "leaks"])

        found = found.mapInArrow(tidy(run), schema)
    return found.select(F.col("leaks").alias("found_leaks"), "row").select("row.*", F.col("found_leaks").alias("leaks"))


def leaking(least_coverage: float = LEAST_COVERAGE) -> Column:
    """Whether any item is covered."""
    return F.exists("leaks", lambda x: x["marked"] >= least_coverage * x["item_words"])


def leak_pairs(documents: DataFrame, benchmark: DataFrame, least_coverage: float = LEAST_COVERAGE) -> DataFrame:
    """One row for each document and item with a tile."""
    found = find_leaks(documents.select("doc_id", "text"), benchmark).select("doc_id", F.explode("leaks").alias("x"))
    share = F.col("x.marked") / F.col("x.item_words")
    return found.select("doc_id", "x.item_id", "x.marked", "x.item_words", share.alias("coverage"), (F.col("x.marked") >= least_coverage * F.col("x.item_words")).alias("contaminated"))
