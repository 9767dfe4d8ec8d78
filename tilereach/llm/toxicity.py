"""Toxicity from the nearest labelled examples by exact TF-IDF cosine.

Terms are words and word beginnings. A bounded sample of labelled rows
(``max_examples``, the rows of least hash) gives the terms that go with a label
and the example vectors; document frequencies are those in all documents. Examples lie in an inverted
index whose postings are cut into blocks with the largest weight in each; a query
adds those maxima up to a bound for each block, visits blocks from the highest bound
down and stops where no block can still hold a neighbour, so the k neighbours are
exact. Votes are weighted by distance and calibrated on the examples, each scored
without itself. Every text is scored whole, in one scan, where it lies.

Cases: a null text counts as empty; a text without any known term gets the share of
toxic ones among such examples; very long texts are read whole; ties among
neighbours go to the smaller example number; repeated labels of an id count once,
toxic if any of them is; rows with a null label or id teach nothing; without any
example every score is 0; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..shipping import ship
from .common import crc_bucket, cut_lineage, text_or_empty, texts_of, tidy

MAX_EXAMPLES = 8192
MAX_TERMS = 2048
#: A term counts if this share of the examples, and two, hold it, and if its chi-square is a share of
#: their number and beyond chance (one in a thousand): no bound depends on the size of the sample alone.
LEAST_SHARE, LEAST_EFFECT, BEYOND_CHANCE = 0.001, 0.005, 10.83
#: Best terms that are taken where none is beyond chance.
FALLBACK_TERMS = 64
BEGINNINGS = (4, 5)
NEIGHBOURS = 15
BLOCK = 64
#: Blocks that are visited one by one before the rest is bounded; a visit costs about as much as all postings of a term.
FIRST_BLOCKS = 3
SLACK = 1e-9
#: Scores of vectors that a task remembers.
SEEN = 20_000
FOLDS = 5
WORD = re.compile(r"\w+")


def term_counts(text: str) -> dict[str, int]:
    """Words, and word beginnings marked with a caret, with their counts."""
    found: dict[str, int] = {}
    for word, n in Counter(WORD.findall(text.lower())).items():
        found[word] = n
        for length in BEGINNINGS:
            if len(word) > length:
                start = "^" + word[:length]
                found[start] = found.get(start, 0) + n
    return found


class BlockMaxIndex:
    """Cosine top-k over unit vectors; exact, by the largest weight of each term in each block."""

    def __init__(self, vectors: list[dict[int, float]], block: int = BLOCK):
        self.count, self.block = len(vectors), block
        self.blocks = -(-self.count // block)
        postings: dict[int, list[tuple[int, float]]] = {}
        for i, vector in enumerate(vectors):
            for term, weight in vector.items():
                postings.setdefault(term, []).append((i, weight))
        self.postings = {t: (np.array([i for i, _ in p]), np.array([w for _, w in p])) for t, p in postings.items()}
        self.most: dict[int, np.ndarray] = {}
        self.cuts: dict[int, np.ndarray] = {}
        for term, (ids, weights) in self.postings.items():
            most = np.zeros(self.blocks)
            np.maximum.at(most, ids // block, weights)
            self.most[term] = most
            self.cuts[term] = np.searchsorted(ids, np.arange(self.blocks + 1) * block)

    def nearest(self, query: dict[int, float], k: int, without: int = -1) -> list[tuple[float, int]]:
        """(similarity, example) of the k nearest with any term in common, best first."""
        terms = [(t, w) for t, w in query.items() if t in self.most]
        if not terms:
            return []
        bounds = sum(w * self.most[t] for t, w in terms)
        order = np.argsort(-bounds, kind="stable")
        order = order[: np.count_nonzero(bounds > 0)]
        best: list[tuple[float, int]] = []
        for b in order[:FIRST_BLOCKS]:
            if len(best) == k and -best[-1][0] > bounds[b] + SLACK:
                return [(-s, i) for s, i in best]
            best = self._better(best, terms, b, k, without)
        # All blocks that can still hold a neighbour, together.
        rest = order[FIRST_BLOCKS:]
        if len(best) == k:
            rest = rest[bounds[rest] + SLACK >= -best[-1][0]]
        if len(rest):
            scores = np.zeros(self.count)
            for t, w in terms:
                ids, weights = self.postings[t]
                scores[ids] += w * weights
            open_block = np.zeros(self.blocks, bool)
            open_block[rest] = True
            hit = np.flatnonzero((scores > 0) & np.repeat(open_block, self.block)[: self.count])
            if len(hit) > k + 1:
                hit = hit[scores[hit] >= np.partition(scores[hit], -k - 1)[-k - 1]]
            best = sorted([*best, *((-float(scores[i]), int(i)) for i in hit if i != without)])[:k]
        return [(-s, i) for s, i in best]

    def _better(self, best: list[tuple[float, int]], terms: list[tuple[int, float]], b: int, k: int, without: int) -> list[tuple[float, int]]:
        scores, begin = np.zeros(self.block), b * self.block
        for t, w in terms:
            (ids, weights), cuts = self.postings[t], self.cuts[t]
            part = slice(cuts[b], cuts[b + 1])
            scores[ids[part] - begin] += w * weights[part]
        return sorted([*best, *((-float(scores[i]), int(i + begin)) for i in np.flatnonzero(scores) if i + begin != without)])[:k]


@dataclass
class Model:
    terms: dict[str, int] = field(default_factory=dict)
    idf: list[float] = field(default_factory=list)
    examples: list[int] = field(default_factory=list)
    toxic: list[int] = field(default_factory=list)
    index: BlockMaxIndex | None = None
    prior: float = 0.0
    slope: float = 4.0
    offset: float = -2.0
    neighbours: int = NEIGHBOURS

    def counts(self, text: str) -> dict[int, int]:
        """How often the text has each term of the model that it has."""
        counts: dict[int, int] = {}
        get = self.terms.get
        for word, n in Counter(WORD.findall(text.lower())).items():
            for term in (word, *("^" + word[:length] for length in BEGINNINGS if len(word) > length)):
                if (at := get(term)) is not None:
                    counts[at] = counts.get(at, 0) + n
        return counts

    def vector(self, text: str) -> dict[int, float]:
        return unit({t: (1 + np.log(n)) * self.idf[t] for t, n in sorted(self.counts(text).items())})

    def vote(self, vector: dict[int, float], without: int = -1) -> tuple[float, list[tuple[float, int]]]:
        near = self.index.nearest(vector, self.neighbours, without) if self.index else []
        weights = [1 / (1.1 - min(s, 1.0)) for s, _ in near]
        return (sum(w * self.toxic[i] for w, (_, i) in zip(weights, near, strict=True)) + self.prior) / (sum(weights) + 1), near

    def score(self, vector: dict[int, float]) -> tuple[float, list[int]]:
        if not self.index:
            return 0.0, []
        raw, near = self.vote(vector)
        return float(1 / (1 + np.exp(-(self.slope * raw + self.offset)))), [self.examples[i] for _, i in near[:3]]


def unit(vector: dict[int, float]) -> dict[int, float]:
    norm = sum(w * w for w in vector.values()) ** 0.5
    return {t: float(w / norm) for t, w in vector.items()} if norm else {}


def calibrate(raw: np.ndarray, toxic: np.ndarray) -> tuple[float, float]:
    """Slope and offset of the logistic curve through smoothed labels, by damped Newton steps."""
    target = np.where(toxic == 1, (toxic.sum() + 1) / (toxic.sum() + 2), 1 / ((toxic == 0).sum() + 2))
    w, x = np.array([4.0, -2.0]), np.stack([raw, np.ones_like(raw)])
    for _ in range(50):
        p = 1 / (1 + np.exp(-(w @ x)))
        gradient = x @ (p - target) + 1e-3 * np.array([w[0], 0])
        hessian = (x * (p * (1 - p))) @ x.T + 1e-3 * np.eye(2)
        step = np.linalg.solve(hessian, gradient)
        w = w - step * min(1.0, 2.0 / max(1e-9, float(np.abs(step).max())))
    return (float(w[0]), float(w[1])) if w[0] > 0 else (4.0, -2.0)


def sample(labels: DataFrame, folds: int = FOLDS, max_examples: int = MAX_EXAMPLES) -> DataFrame:
    """At most ``max_examples`` rows (doc_id, toxic) outside the held-out fold, those of least hash."""
    known = labels.filter("doc_id IS NOT NULL AND toxic IS NOT NULL").filter(crc_bucket("doc_id", folds) != 0)
    one = known.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    return one.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_examples)


def document_frequencies(documents: DataFrame, model: Model) -> tuple[dict[int, int], int]:
    """How many of all documents hold each term of the model, and how many there are; at most MAX_TERMS + 1 numbers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = np.zeros(len(model.terms) + 1, np.int64), 0
        for batch in batches:
            rows += batch.num_rows
            for text in texts_of(batch.column(0)):
                held[list(model.counts(text))] += 1
        held[-1] = rows
        yield pa.RecordBatch.from_arrays([pa.array(np.append(np.arange(len(model.terms)), -1), pa.int32()), pa.array(held)], ["term", "n"])

    found = {r["term"]: r["n"] for r in documents.select(text_or_empty().alias("text")).mapInArrow(tidy(run), "term int, n bigint").groupBy("term").agg(F.sum("n").alias("n")).collect()}
    return found, found.pop(-1, 0)


def fit(documents: DataFrame, labels: DataFrame, max_examples: int = MAX_EXAMPLES) -> Model:
    """The model; what reaches the driver is bounded by ``max_examples`` and ``MAX_TERMS``."""
    spark = documents.sparkSession
    picked = spark.createDataFrame([tuple(r) for r in sample(labels, max_examples=max_examples).collect()], "doc_id bigint, toxic int")
    # max_examples rows of two numbers.
    train = documents.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).join(F.broadcast(picked), "doc_id")

    ship(documents.sparkSession)

    def frequencies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        every, bad, rows, toxic_rows = Counter(), Counter(), 0, 0
        for batch in batches:
            for text, toxic in zip(texts_of(batch.column(1)), batch.column(2).to_pylist(), strict=True):
                terms = term_counts(text)
                every.update(terms.keys())
                rows, toxic_rows = rows + 1, toxic_rows + toxic
                if toxic:
                    bad.update(terms.keys())
        names = ["", *every]
        yield pa.RecordBatch.from_arrays([pa.array(names), pa.array([rows, *every.values()], pa.int64()), pa.array([toxic_rows, *(bad[t] for t in every)], pa.int64())], ["term", "n", "bad"])

    counts = train.mapInArrow(tidy(frequencies), "term string, n bigint, bad bigint").groupBy("term").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    counts = cut_lineage(counts.filter("n > 1 OR term = ''"))
    total = {r["term"]: (r["n"], r["bad"]) for r in counts.filter("term = ''").collect()}.get("", (0, 0))
    if not total[0] or total[1] in (0, total[0]):
        return Model()
    n, bad, rows, toxic_rows = F.col("n").cast("double"), F.col("bad").cast("double"), float(total[0]), float(total[1])
    cross = bad * (rows - toxic_rows - n + bad) - (n - bad) * (toxic_rows - bad)
    chi = rows * cross * cross / (n * (rows - n) * toxic_rows * (rows - toxic_rows))
    ranked = counts.filter(F.col("term") != "").filter((n < rows) & (n >= LEAST_SHARE * rows)).withColumn("chi", chi).orderBy(F.desc("chi"), "term").limit(MAX_TERMS).collect()
    chosen = [r["term"] for r in ranked if r["chi"] >= max(BEYOND_CHANCE, LEAST_EFFECT * rows)] or [r["term"] for r in ranked[:FALLBACK_TERMS]]
    model = Model(terms={t: i for i, t in enumerate(sorted(chosen))})
    held, every = document_frequencies(documents, model)
    model.idf = [float(np.log((1 + every) / (1 + held.get(i, 0)))) for i in range(len(model.terms))]

    def vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [model.vector(text) for text in texts_of(batch.column(1))]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(2), pa.array([list(v) for v in found], pa.list_(pa.int32())), pa.array([list(v.values()) for v in found], pa.list_(pa.float64()))],
                ["doc_id", "toxic", "terms", "weights"],
            )

    known = sorted(train.mapInArrow(vectors, "doc_id bigint, toxic int, terms array<int>, weights array<double>").collect(), key=lambda r: (r["doc_id"], r["terms"]))
    silent = [r["toxic"] for r in known if not r["terms"]]
    known = [r for r in known if r["terms"]]
    model.prior = (sum(silent) + 0.5) / (len(silent) + 1)
    model.examples, model.toxic = [r["doc_id"] for r in known], [r["toxic"] for r in known]
    kept = [dict(zip(r["terms"], r["weights"], strict=True)) for r in known]
    model.index = BlockMaxIndex(kept)
    raw = [model.vote(v, without=i)[0] for i, v in enumerate(kept)] + [model.prior] * len(silent)
    model.slope, model.offset = calibrate(np.array(raw), np.array([*model.toxic, *silent]))
    return model


def score(documents: DataFrame, model: Model) -> DataFrame:
    """Every column of ``documents`` and ``toxicity`` struct(score, evidence)."""
    documents = documents.drop("toxicity")
    shared = documents.sparkSession.sparkContext.broadcast(model)
    schema = documents.withColumn("text", F.col("text").cast("string")).select(F.struct("*").alias("row")).schema

    ship(documents.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one, seen = shared.value, {}
        for batch in batches:
            scores, evidence = [], []
            for text in texts_of(batch.column(0).field("text")):
                vector = one.vector(text)
                # A digest for the vector: the vectors themselves would fill a worker's memory.
                key = xxhash.xxh3_128_digest(np.array([*vector, *vector.values()]).tobytes())
                if (found := seen.get(key)) is None:
                    if len(seen) >= SEEN:
                        seen.clear()
                    found = seen[key] = one.score(vector)
                scores.append(found[0])
                evidence.append(found[1])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64()), pa.array(evidence, pa.list_(pa.int64()))], ["row", "score", "evidence"])

    # The text goes over once, inside the row.
    out = documents.withColumn("text", F.col("text").cast("string")).select(F.struct("*").alias("row")).mapInArrow(tidy(run), schema.add("score", T.DoubleType()).add("evidence", T.ArrayType(T.LongType())))
    return out.select(F.struct("score", "evidence").alias("toxicity"), "row").select("row.*", "toxicity")
