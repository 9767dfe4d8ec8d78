"""Packing token sequences by best-fit decreasing.

Texts are tokenised once. What is longer than a window is first cut into full
windows; the rest of each document is one piece of fewer tokens. Best fit
decreasing looks only at lengths, so the plan is made from the number of pieces of
each length, at most ``window`` numbers, whatever the size of the corpus: lengths
fall, a segment tree over remaining capacities finds the tightest open window, and
windows of one kind take their pieces together. The plan says, for each range of
ranks within a length, which windows and which offset they get, and every piece
finds its place by its rank.

Ranks within a length are counted within salted parts of it first, so no length
has to be ordered in one task.

Cases: a null text counts as empty and has the end token only; repeated rows are
packed as often as they stand there; a null id is kept; an empty table gives no
rows; other columns are ignored.
"""

from __future__ import annotations

import base64
import re
import zlib
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window
from tokenizers import Tokenizer

from ..shipping import ship
from .common import cut_lineage, text_or_empty, texts_of, tidy

WINDOW = 1024
#: The tokenizer, and its ranks in another form that is read faster; both give the same ids.
TOKENIZER, VOCABULARY = "byte_bpe_50k.json", "byte_bpe_50k.tiktoken"
ADDED_TOKENS = {"<|endoftext|>": 50256}
#: Texts with such runs go to the slower library, as the faster one overflows on them.
LONG_RUN = re.compile(r"\s{512}|\S{4096}")
END_TOKEN = 0
PARTS = 64


@lru_cache(maxsize=1)
def tokenizer(path: str) -> Tokenizer:
    return Tokenizer.from_file(path)


@lru_cache(maxsize=1)
def encoder(path: str, slow_path: str | None = None) -> Callable[[str], list[int]]:
    """Ids of a whole text, those of ``tokenizers``; the added token is found in text."""
    from tilereach import _tokenizer_assets
    import tiktoken

    slow_path = slow_path or _tokenizer_assets.path(TOKENIZER)
    with open(path, "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=ADDED_TOKENS)

    def encode(text: str) -> list[int]:
        if LONG_RUN.search(text):
            return tokenizer(slow_path).encode(text, add_special_tokens=False).ids
        if any(t in text for t in ADDED_TOKENS):
            return own.encode(text, allowed_special="all", disallowed_special=())
        return own.encode_ordinary(text)

    return encode


PIECE = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint"


def pieces(documents: DataFrame, window: int = WINDOW, vocabulary: str | None = None) -> DataFrame:
    """The pieces of every document; all but the last of each fill a window."""
    if vocabulary is None:
        from tilereach import _tokenizer_assets

        vocabulary = _tokenizer_assets.path(VOCABULARY)

    ship(documents.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(vocabulary)
        for batch in batches:
            rows: list[tuple] = []
            for doc_id, text in zip(batch.column(0).to_pylist(), texts_of(batch.column(1)), strict=True):
                ids = np.array([*encode(text), END_TOKEN], dtype="<u4")
                rows += [(doc_id, at, min(window, len(ids) - at), zlib.crc32(ids[at : at + window].data), len(ids)) for at in range(0, len(ids), window)]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)] if rows else [pa.array([], pa.int64())] * 5, ["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    return documents.select(F.col("doc_id").cast("long"), text_or_empty().alias("text")).mapInArrow(tidy(run), PIECE)


class CapacityTree:
    """Windows by remaining capacity; finds the least capacity that still fits."""

    def __init__(self, window: int):
        self.size = 1 << window.bit_length()
        self.open = [0] * (2 * self.size)
        self.runs: list[list[tuple[int, int]]] = [[] for _ in range(window + 1)]

    def _count(self, capacity: int, change: int) -> None:
        node = capacity + self.size
        while node:
            self.open[node] += change
            node >>= 1

    def put(self, capacity: int, first: int, count: int) -> None:
        if count and capacity:
            self.runs[capacity].append((first, count))
            self._count(capacity, count)

    def take(self, capacity: int) -> tuple[int, int]:
        first, count = self.runs[capacity].pop()
        self._count(capacity, -count)
        return first, count

    def tightest(self, length: int) -> int | None:
        node = length + self.size
        if self.open[node]:
            return length
        while node > 1:
            if node % 2 == 0 and self.open[node + 1]:
                node += 1
                while node < self.size:
                    node = 2 * node if self.open[2 * node] else 2 * node + 1
                return node - self.size
            node >>= 1
        return None


def best_fit_decreasing(counts: dict[int, int], window: int = WINDOW) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, past rank, first sequence, offset) rows that place every rank of every length.

    Pieces of one length go into the tightest window until it is full to less than
    that length; windows alike are filled together, one row for each slot in them.
    """
    tree, plan, opened = CapacityTree(window), [], 0
    for length in sorted(counts, reverse=True):
        rank, left = 0, counts[length]
        while left:
            capacity = tree.tightest(length)
            if capacity is None:
                capacity, slots = window, window // length
                first, count = opened, -(-left // slots)
                opened += count
            else:
                first, count = tree.take(capacity)
                slots = capacity // length
            full = min(count, left // slots)
            for used, windows in ((slots, full), (left - full * slots, 1)):
                if not windows or not used or (windows, used) != (full, slots) and full == count:
                    continue
                for slot in range(used):
                    plan.append((length, rank, rank + windows, first, window - capacity + slot * length))
                    rank += windows
                tree.put(capacity - used * length, first, windows)
                first, count, left = first + windows, count - windows, left - used * windows
                if count == 0:
                    break
                full = 0 if used == slots and windows == full else full
            tree.put(capacity, first, count)
    return plan


def pack(documents: DataFrame, window: int = WINDOW, vocabulary: str | None = None, parts: int = PARTS) -> DataFrame:
    """Every piece with its sequence_id and offset."""
    spark = documents.sparkSession
    part = F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(parts)).cast("int")
    cut = cut_lineage(pieces(documents, window, vocabulary).withColumn("part", part))
    rest = cut.filter(F.col("length") < window)
    # At most window * parts counts, whatever the corpus.
    sizes = sorted((r["length"], r["part"], r["n"]) for r in rest.groupBy("length", "part").agg(F.count("*").alias("n")).collect())
    counts: dict[int, int] = {}
    bases = []
    for length, own, n in sizes:
        bases.append((length, own, counts.get(length, 0)))
        counts[length] = counts.get(length, 0) + n
    plan = best_fit_decreasing(counts, window)
    base_rows = _frame(spark, bases, "length bigint, part int, base bigint")
    plan_rows = _frame(spark, plan, "length bigint, from_rank bigint, to_rank bigint, first_sequence bigint, offset bigint")
    order = Window.partitionBy("length", "part").orderBy("doc_id", "start", "ids_crc32")
    ranked = rest.withColumn("rank", F.row_number().over(order) - 1).join(F.broadcast(base_rows), ["length", "part"]).withColumn("rank", F.col("rank") + F.col("base"))
    placed = ranked.join(F.broadcast(plan_rows), "length").filter("rank >= from_rank and rank < to_rank")
    columns = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"]
    placed = placed.select(*columns, (F.col("first_sequence") + F.col("rank") - F.col("from_rank")).alias("sequence_id"), "offset")
    return placed.unionByName(_whole_windows(cut, window, columns, 1 + max((first + b - a - 1 for _, a, b, first, _ in plan), default=-1)))


def _whole_windows(cut: DataFrame, window: int, columns: list[str], first: int) -> DataFrame:
    """Pieces that fill a window have a sequence each; they stay where they lie and are numbered by partition and place in it."""
    full = cut.filter(F.col("length") == window).select(*columns, F.monotonically_increasing_id().alias("place"))
    numbered = full.withColumns({"at": F.shiftright("place", 33).cast("int"), "nth": F.col("place").bitwiseAND(F.lit((1 << 33) - 1))})
    # One count for each partition.
    counts = sorted((r["at"], r["n"]) for r in numbered.groupBy("at").agg(F.count("*").alias("n")).collect())
    bases, base = [], first
    for at, n in counts:
        bases.append((at, base))
        base += n
    based = numbered.join(F.broadcast(_frame(cut.sparkSession, bases, "at int, base bigint")), "at")
    return based.select(*columns, (F.col("base") + F.col("nth")).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))


def _frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows or [], schema)
