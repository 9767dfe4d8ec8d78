"""Cross-site boilerplate lines by distinct-site spread, in SQL expressions only.

One HyperLogLog sketch of sites per line hash, merged by aggregation, gives each
line's spread. Lines far below the threshold stay, lines far above it are
boilerplate, and lines near it get an exact distinct count of sites. Boilerplate
lines leave every document. Only a document that has nothing else stays whole: it is
a copy of other ones, which a document-level stage has to judge.

Cases: a null text counts as empty; empty lines are never boilerplate; a null
source is no site; a document without its id is keyed by its text; repeated rows
are treated alike; very long texts cost one row for each line; an empty table gives
no rows; other columns pass through, but one named like the result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_or_empty

MIN_SITES = 10
#: What a document of its own holds outside boilerplate.
OWN = r"[^ \t\n\x0B\f\r]"
SALTS = 32
SKETCH_BITS = 12
#: Relative width of the band that is counted exactly: over six standard errors of a sketch of 2^12 registers.
NEAR = 0.12


def _lines(text: Column) -> Column:
    return F.split(text, "\n", -1)


def site_spread(lines: DataFrame) -> DataFrame:
    """(line, sketch) of rows (line, site)."""
    return lines.groupBy("line").agg(F.hll_sketch_agg("site", F.lit(SKETCH_BITS)).alias("sketch"))


def _among(rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """Rows (line, key, ...) whose line is wanted; one line of very many documents is dealt over ``SALTS`` tasks."""
    salted = wanted.select("line", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    return rows.withColumn("salt", F.pmod(F.xxhash64("key"), F.lit(SALTS)).cast("int")).join(salted, ["line", "salt"], "left_semi").drop("salt")


def boilerplate(lines: DataFrame, min_sites: int = MIN_SITES) -> DataFrame:
    """Hashes of lines on at least ``min_sites`` distinct sites, of rows (line, site, key)."""
    spread = site_spread(lines).select("line", F.hll_sketch_estimate("sketch").alias("estimate")).filter(F.col("estimate") >= (1 - NEAR) * min_sites)
    far = spread.filter(F.col("estimate") > (1 + NEAR) * min_sites).select("line")
    near = spread.filter(F.col("estimate") <= (1 + NEAR) * min_sites).select("line")
    exact = _among(lines, near).groupBy("line").agg(F.countDistinct("site").alias("sites"))
    return far.unionByName(exact.filter(F.col("sites") >= min_sites).select("line"))


def strip_boilerplate(documents: DataFrame, min_sites: int = MIN_SITES) -> DataFrame:
    """Every column of ``documents`` and ``dedup`` struct(kept, n_lines, n_removed, removed_chars).

    removed_chars counts the lines without their line breaks.
    """
    documents = documents.drop("dedup")
    key = F.coalesce(F.col("doc_id").cast("long"), F.xxhash64("text"))
    own = documents.select(key.alias("key"), F.col("source").cast("string").alias("site"), F.explode(_lines(text_or_empty())).alias("line"))
    own = own.filter("line <> ''").select("key", "site", F.xxhash64("line").alias("line"))
    found = boilerplate(own, min_sites)
    hits = _among(own.select("key", "line"), found).groupBy("key").agg(F.collect_set("line").alias("hits"))
    packed = documents.select(F.struct("*").alias("row"), key.alias("key"), text_or_empty().alias("text"))
    joined = packed.join(hits, "key", "left").select("row", "text", F.coalesce("hits", F.array().cast("array<bigint>")).alias("hits"))
    lines = _lines(F.col("text"))
    kept = F.when(F.size("hits") == 0, lines).otherwise(F.filter(lines, lambda x: (x == "") | ~F.array_contains(F.col("hits"), F.xxhash64(x))))
    split = joined.withColumns({"lines": lines, "kept": kept})
    removed = F.length("text") - (F.size("lines") - 1) - F.length(F.array_join("kept", ""))
    whole = ~F.array_join("kept", "").rlike(OWN)
    judged = split.withColumn("removed", removed).withColumn("whole", whole)
    result = F.struct(
        F.when(F.col("whole") | (F.size("hits") == 0), F.col("text")).otherwise(F.array_join("kept", "\n")).alias("kept"),
        F.size("lines").cast("long").alias("n_lines"),
        F.when(F.col("whole"), 0).otherwise(F.size("lines") - F.size("kept")).cast("long").alias("n_removed"),
        F.when(F.col("whole"), 0).otherwise(F.col("removed")).cast("long").alias("removed_chars"),
    )
    return judged.select("row", result.alias("dedup")).select("row.*", "dedup")


def digests(stripped: DataFrame) -> DataFrame:
    return stripped.select("doc_id", "dedup.n_lines", "dedup.n_removed", "dedup.removed_chars", F.sha2("dedup.kept", 256).alias("kept_sha256"))


SQL = f"""
WITH d AS (SELECT doc_id, source, row_number() OVER () AS rid, coalesce(text, '') AS text FROM documents),
l AS (SELECT rid, source, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM d),
b AS (SELECT line FROM l WHERE line <> '' GROUP BY line HAVING count(DISTINCT source) >= {MIN_SITES}),
k AS (
  SELECT l.rid, count(*) AS n_lines, count(b.line) AS n_removed, CAST(coalesce(sum(length(b.line)), 0) AS BIGINT) AS removed_chars,
    coalesce(string_agg(l.line, chr(10) ORDER BY l.i) FILTER (b.line IS NULL), '') AS kept
  FROM l LEFT JOIN b ON l.line = b.line GROUP BY l.rid)
SELECT doc_id, n_lines, CASE WHEN own THEN n_removed ELSE 0 END AS n_removed, CASE WHEN own THEN removed_chars ELSE 0 END AS removed_chars,
  sha256(CASE WHEN own THEN kept ELSE text END) AS kept_sha256
FROM d JOIN (SELECT *, regexp_matches(kept, '[^ \\t\\n\\x0B\\f\\r]') AS own FROM k) USING (rid)
"""
