"""Document fingerprints by consistent weighted sampling, in SQL expressions only.

Every term of a text carries a weight (how often it occurs). For sample k, each
term draws r, c ~ Gamma(2, 1) and b ~ U(0, 1) from a hash of (term, k), quantises
its log weight on the grid that r and b fix, and the term with the least
c / (y * exp(r)) wins. Two texts pick the same (term, grid step) with a
probability equal to their generalised Jaccard similarity, sum of minima over sum
of maxima of the weights.

Cases: a null text counts as empty; an empty text has the fingerprint of all
zeros, and two empty texts have likeness 1; texts shorter than a shingle are one
term; equal ids are ordered by text; a null id sorts first; repeated rows stay
separate rows; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import bound, text_or_empty

SAMPLES = 24
SHINGLE_WORDS = 5
ROWS_PER_RANGE = 1024
MOST_RANGES = 4096


def shingles(text: Column, shingle_words: int = SHINGLE_WORDS) -> Column:
    """Hashes of all word shingles of a text, repeats included; the lowest bit is left free."""

    def shingled(hashed: Column) -> Column:
        full = F.transform(hashed, lambda x, i: F.xxhash64(x, *(F.get(hashed, i + j) for j in range(1, shingle_words))).bitwiseAND(F.lit(-2)))
        return F.slice(full, 1, F.greatest(F.size(hashed) - (shingle_words - 1), F.lit(1)))

    return bound(F.transform(F.filter(F.split(F.lower(text), r"\s+"), lambda w: w != ""), lambda w: F.xxhash64(w)), shingled)


def term_weights(one: Column, two: Column) -> Column:
    """array<struct<term bigint, weight int, held int>> of two arrays of shingles; held is 1 for the first, 2 for the second, 3 for a term with one weight in both."""

    def alike(terms: Column, held: int) -> Column:
        return F.transform(terms, lambda x: F.struct(x.alias("term"), F.lit(1).alias("weight"), F.lit(held).alias("held")))

    def single(a: Column, b: Column) -> Column:
        return F.concat(alike(F.array_intersect(a, b), 3), alike(F.array_except(a, b), 1), alike(F.array_except(b, a), 2))

    def counted(ordered: Column) -> Column:
        starts = F.filter(F.sequence(F.lit(0), F.size(ordered) - 1), lambda i: (i == 0) | (F.get(ordered, i) != F.get(ordered, i - 1)))
        return bound(starts, lambda at: F.transform(at, lambda s, j: F.struct(F.get(ordered, s).alias("value"), (F.coalesce(F.get(at, j + 1), F.size(ordered)) - s).alias("weight"))))

    def merged(runs: Column) -> Column:
        side = lambda x: x["value"].bitwiseAND(F.lit(1))
        term = lambda x: x["value"].bitwiseAND(F.lit(-2))
        twin = lambda x, i: F.coalesce((term(F.get(runs, i)) == term(x)) & (F.get(runs, i)["weight"] == x["weight"]), F.lit(False))
        held = F.transform(runs, lambda x, i: F.struct(term(x).alias("term"), x["weight"].alias("weight"), F.when(side(x) == 0, F.when(twin(x, i + 1), 3).otherwise(1)).when(twin(x, i - 1), 0).otherwise(2).alias("held")))
        return F.filter(held, lambda x: x["held"] > 0)

    def both(a: Column, b: Column) -> Column:
        plain = (F.size(F.array_distinct(a)) == F.size(a)) & (F.size(F.array_distinct(b)) == F.size(b))
        sorted_runs = bound(F.sort_array(F.concat(a, F.transform(b, lambda x: x.bitwiseOR(F.lit(1))))), counted)
        return F.when(plain, single(a, b)).otherwise(bound(sorted_runs, merged))

    return bound(one, lambda a: bound(two, lambda b: both(a, b)))


def _uniform(bits: Column, shift: int) -> Column:
    """25 bits of a hash as a number strictly between 0 and 1."""
    return (F.shiftrightunsigned(bits, shift).bitwiseAND(F.lit(0x1FFFFFF)) + F.lit(0.5)) / F.lit(float(1 << 25))


def sample_key(term: Column, weight: Column, k: int) -> Column:
    """A long that orders terms by their draw for sample k; its low half names (term, grid step)."""
    one, two = F.xxhash64(term, F.lit(2 * k)), F.xxhash64(term, F.lit(2 * k + 1))
    r = -F.log(_uniform(one, 0) * _uniform(one, 25))
    log_c = F.log(-F.log(_uniform(two, 0) * _uniform(two, 25)))
    b = (F.shiftrightunsigned(one, 50).bitwiseAND(F.lit(0x3FFF)) * F.lit(16384) + F.shiftrightunsigned(two, 50).bitwiseAND(F.lit(0x3FFF)) + F.lit(0.5)) / F.lit(float(1 << 28))
    step = F.when(weight == 1, F.lit(0).cast("long")).otherwise(F.floor(F.log(weight.cast("double")) / r + b))
    log_a = log_c - r * (step - b + F.lit(1.0))
    high = F.shiftleft((log_a * F.lit(float(1 << 24))).cast("long"), 32)
    name = one.bitwiseXOR(F.shiftrightunsigned(one, 32)).bitwiseXOR(step * F.lit(0x9E3779B1))
    return high.bitwiseOR(name.bitwiseAND(F.lit(0xFFFFFFFF)))


def least_keys(terms: DataFrame, names: dict[str, int], samples: int, others: list[str]) -> DataFrame:
    """Rows (others) with the least key of every sample, for each name over the terms that its text holds, of rows (others, t).

    A key is drawn once for a term, whichever texts hold it: least keys are formed by holder first.
    """
    held = terms.groupBy(*others, F.col("t.held").alias("held")).agg(*(F.min(sample_key(F.col("t.term"), F.col("t.weight"), k)).alias(f"k{k}") for k in range(samples)))
    own = lambda bit, k: F.min(F.when(F.col("held").bitwiseAND(F.lit(bit)) != 0, F.col(f"k{k}")))
    return held.groupBy(*others).agg(*(own(bit, k).alias(f"{name}{k}") for name, bit in names.items() for k in range(samples)))


def likeness(one: list[Column], two: list[Column]) -> Column:
    """Share of equal samples; the unbiased estimate of generalised Jaccard."""
    equal = sum((F.when(a.eqNullSafe(b), 1).otherwise(0) for a, b in zip(one, two, strict=True)), F.lit(0))
    return equal / F.lit(float(len(one)))


def as_string(samples: list[Column]) -> Column:
    return F.concat(*(F.lower(F.lpad(F.hex(F.coalesce(s, F.lit(0))), 8, "0")) for s in samples))


def fingerprints(documents: DataFrame, samples: int = SAMPLES, shingle_words: int = SHINGLE_WORDS) -> DataFrame:
    """doc_id and fingerprint of each row; no shuffle but that of the samples."""
    rows = documents.select("doc_id", text_or_empty().alias("text")).withColumn("row", F.monotonically_increasing_id())
    exploded = rows.select("row", "doc_id", F.explode_outer(term_weights(shingles(F.col("text"), shingle_words), F.array().cast("array<bigint>"))).alias("t"))
    low = [F.col(f"s{k}").bitwiseAND(F.lit(0xFFFFFFFF)) for k in range(samples)]
    found = least_keys(exploded, {"s": 1}, samples, ["row", "doc_id"])
    return found.select("doc_id", as_string(low).alias("fingerprint"))


def id_ranges(documents: DataFrame, rows_per_range: int = ROWS_PER_RANGE, most: int = MOST_RANGES) -> list[int]:
    """Bounds that cut the ids into ranges of about equal size; at most ``most`` numbers reach the driver."""
    rows = documents.count()
    parts = min(most, max(1, -(-rows // rows_per_range)))
    if parts == 1:
        return []
    shares = [i / parts for i in range(1, parts)]
    found = documents.agg(F.percentile_approx(F.col("doc_id"), shares, 20 * parts)).first()[0]
    return sorted(set(found or []))


def edited_fingerprints(documents: DataFrame, samples: int = SAMPLES, shingle_words: int = SHINGLE_WORDS, rows_per_range: int = ROWS_PER_RANGE) -> DataFrame:
    """Fingerprint of each text and of its edited text, whose last half is the start of the next document.

    The only shuffle deals whole texts by range of ids. A copy of the first row of
    each range stands at the end of the range before, so that the next document is
    always a neighbour; those copies leave again before the result.
    """
    bounds = id_ranges(documents, rows_per_range)
    part = F.size(F.filter(F.array(*map(F.lit, bounds)).cast("array<bigint>"), lambda b: b <= F.col("doc_id"))) if bounds else F.lit(0)
    part = F.when(F.col("doc_id").isNull(), F.lit(-1)).otherwise(part)
    rows = documents.select("doc_id", text_or_empty().alias("text"), part.cast("int").alias("part"))
    # One number for each range, at most MOST_RANGES + 1 of them.
    firsts = {r["part"]: r["first_id"] for r in rows.groupBy("part").agg(F.min("doc_id").alias("first_id")).collect()}
    order = sorted(firsts)
    before = {p: order[i - 1] for i, p in enumerate(order)}
    if not order:
        order, before, firsts = [0], {0: 0}, {0: None}
    to_before = F.create_map(*(F.lit(x) for p in order for x in (p, before[p])))
    first_of = F.create_map(*(x for p in order for x in (F.lit(p), F.lit(firsts[p]).cast("long"))))
    heads = (
        rows.filter(F.col("doc_id").eqNullSafe(first_of[F.col("part")]))
        .groupBy("part", "doc_id").agg(F.min("text").alias("text"))
        .select("doc_id", "text", to_before[F.col("part")].alias("part"), F.lit(1).alias("ghost"))
    )
    every = rows.select("doc_id", "text", "part", F.lit(0).alias("ghost")).unionByName(heads)
    line = Window.partitionBy("part").orderBy("ghost", F.col("doc_id").asc_nulls_first(), "text")
    near = every.withColumns({"row": F.row_number().over(line), "following": F.lead("text").over(line), "n_chars": F.length("text").cast("long")})
    half = F.floor(F.col("n_chars") / 2).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), F.col("n_chars").cast("int") - half), F.substring(F.col("following"), F.lit(1), half))
    near = near.withColumn("edited", F.when(F.col("ghost") == 0, edited))
    near = near.withColumn("edited_sha256", F.sha2(F.col("edited"), 256))
    kept = ["part", "row", "ghost", "doc_id", "n_chars", "edited_sha256"]
    texts = (shingles(F.coalesce(c, F.lit("")), shingle_words) for c in (F.col("text"), F.col("edited")))
    terms = near.select(*kept, F.explode_outer(term_weights(*texts)).alias("t"))
    low = F.lit(0xFFFFFFFF)
    # Dealt by "part" already, so this needs no further exchange.
    found = least_keys(terms, {"s": 1, "e": 2}, samples, kept)
    own, other = ([F.col(f"{n}{k}").bitwiseAND(low) for k in range(samples)] for n in "se")
    after = Window.partitionBy("part").orderBy("row")
    found = found.withColumns({f"n{k}": F.lead(f"s{k}").over(after) for k in range(samples)})
    following = [F.col(f"n{k}").bitwiseAND(low) for k in range(samples)]
    return found.filter("ghost = 0").select(
        "doc_id", "n_chars", "edited_sha256", as_string(own).alias("fingerprint"), as_string(other).alias("edited_fingerprint"),
        likeness(own, other).alias("near_edited"), likeness(own, following).alias("near_next"),
    )
