"""Personal data by weak supervision, in SQL expressions only.

Strict patterns give the base spans, which always stay. Looser patterns give further
candidates. On every candidate a few labelers vote yes, no or nothing: the strict
pattern's own check, a checksum or range rule, a gazetteer of words that announce
such data, and the characters around the span. Expectation-maximisation over the
counts of vote patterns (at most 3^4 for each kind, whatever the corpus) estimates how
reliable each labeler is and how likely each pattern is personal data. Those
likelihoods then train the span classifier: weights of the votes, the word before, the
word after and the length, from which every further candidate gets its log odds.

Offsets are code points, the end exclusive. Patterns use possessive repeats and start
only where a run starts, so they take time in proportion to the text, whatever it holds.

Cases: a null text counts as empty; very long texts are read whole; repeated rows
stay separate rows; an empty table gives no rows; a corpus without further candidates
has base spans only; other columns are ignored.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bound, cut_lineage, text_or_empty

KINDS = ("email", "ip", "card", "phone")
# The strict pattern of each kind, leftmost and non-overlapping.
STRICT = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    # A whole run of 13 to 19 digits; runs of other lengths are no match.
    "card": r"(?<![0-9])(?<![0-9][ -])[0-9](?:[ -]?[0-9]){12,18}+(?![ -]?[0-9])",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}
#: Looser forms: written-out addresses, numbers without their country code, colon groups, cards in other spacing.
LOOSE = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}+(?: ?(?:\(at\)|\[at\]|\{at\}) ?[A-Za-z0-9-]{1,63}+(?:(?: ?(?:\(dot\)|\[dot\]|\{dot\}) ?| dot |\.)[A-Za-z0-9-]{2,63}+){1,4}+| at [A-Za-z0-9-]{1,63}+(?: dot [A-Za-z0-9-]{2,63}+){1,4}+)",
    "ip": r"(?<![0-9A-Fa-f:])(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}(?![0-9A-Fa-f:])",
    "card": r"(?<![0-9])(?:[0-9]{4}[./_]){3}[0-9]{1,7}(?![0-9])",
    "phone": r"(?<![0-9+(])(?:\([0-9]{3}\) ?|[0-9]{3}[-. ])[0-9]{3}[-. ][0-9]{4}(?![0-9])",
}
#: A text without this can hold no span of the kind.
NEEDS = {"email": "@", "phone": "+"}
#: Words that announce personal data, and words that announce other numbers.
GAZETTEER = ("email", "e-mail", "mail", "contact", "phone", "tel", "telephone", "mobile", "call", "fax", "card", "visa", "ip", "host", "server", "address", "write")
OTHER_NUMBERS = ("version", "isbn", "section", "page", "invoice", "figure", "table", "order", "chapter")
CONTEXT = 48
#: Matches and gaps on either side that surroundings of so many characters can lie in: a match has three characters at least.
NEAREST = 2 * CONTEXT // 3 + 1
#: Elements of an array that are summed, or compared, together.
PART = 128
ROUNDS = 30


def _sums(lengths: Column) -> Column:
    """The sum of all elements before each. An array is copied for each element that is appended, so sums are formed in parts."""
    append = lambda total, x: F.array_append(total, F.element_at(total, -1) + x)
    zero = F.array(F.lit(0))
    parts = F.transform(F.sequence(F.lit(0), F.floor((F.size(lengths) - 1) / PART).cast("int")), lambda p: F.slice(lengths, p * PART + 1, PART))
    inner = F.transform(parts, lambda part: F.aggregate(part, zero, append))
    bases = lambda s: F.aggregate(s, zero, lambda total, own: F.array_append(total, F.element_at(total, -1) + F.element_at(own, -1)))
    shifted = lambda s, at: F.flatten(F.transform(s, lambda own, i: F.transform(F.slice(own, 1, F.size(own) - 1), lambda x: x + F.get(at, i))))
    return bound(inner, lambda s: bound(bases(s), lambda at: shifted(s, at)))


def found_spans(text: Column, pattern: str) -> Column:
    """array<struct<start, text, left, right>> of all matches with their surroundings, code points; what lies between matches gives the places.

    The work grows with the text and the number of matches, not with their product: surroundings are
    put together from the few nearest matches and the ends of what lies between them.
    """

    def tail(c: Column) -> Column:
        return F.substring(c, -CONTEXT, CONTEXT)

    def head(c: Column) -> Column:
        return F.substring(c, 1, CONTEXT)

    def spans(matches: Column, gaps: Column) -> Column:
        before = F.flatten(F.transform(matches, lambda m, i: F.array(tail(F.get(gaps, i)), tail(m))))
        after = F.flatten(F.transform(matches, lambda m, i: F.array(head(m), head(F.get(gaps, i + 1)))))
        sums = _sums(F.transform(matches, lambda m, i: F.length(m) + F.length(F.get(gaps, i))))

        def span(m: Column, i: Column, at: Column, l: Column, r: Column) -> Column:
            first = F.greatest(2 * i - NEAREST, F.lit(0))
            left = tail(F.array_join(F.slice(l, first + 1, 2 * i - first + 1), ""))
            right = head(F.array_join(F.slice(r, 2 * i + 2, NEAREST), ""))
            return F.struct((F.get(at, i) + F.length(F.get(gaps, i))).alias("start"), m.alias("text"), left.alias("left"), right.alias("right"))

        return bound(sums, lambda at: bound(before, lambda l: bound(after, lambda r: F.transform(matches, lambda m, i: span(m, i, at, l, r)))))

    def places(matches: Column) -> Column:
        none = F.array().cast("array<struct<start:int,text:string,left:string,right:string>>")
        return F.when(F.size(matches) > 0, bound(F.split(text, pattern, -1), lambda gaps: spans(matches, gaps))).otherwise(none)

    return bound(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), places)


def _digits(text: Column) -> Column:
    return F.regexp_replace(text, "[^0-9]", "")


def luhn(text: Column) -> Column:
    def valid(digits: Column) -> Column:
        def add(total: Column, i: Column) -> Column:
            d = F.substring(digits, F.length(digits) - i + 1, F.lit(1)).cast("int") * (2 - i % 2)
            return total + F.when(d > 9, d - 9).otherwise(d)

        return F.aggregate(F.sequence(F.lit(1), F.greatest(F.length(digits), F.lit(1))), F.lit(0), add) % 10 == 0

    return bound(_digits(text), valid)


def _small_parts(text: Column) -> Column:
    part = lambda p: F.regexp_replace(p, "^0+(?=.)", "")
    return F.forall(F.split(text, r"\."), lambda p: (F.length(part(p)) <= 3) & (part(p).cast("int") <= 255))


def _proper(kind: str, text: Column) -> Column:
    """What a strict match has to fulfil besides its pattern."""
    if kind == "ip":
        return _small_parts(text)
    if kind == "card":
        return luhn(text)
    if kind == "phone":
        return F.length(_digits(text)).between(9, 15)
    return F.lit(True)


def _plausible(kind: str, text: Column) -> Column:
    """The checksum or range labeler on a looser match."""
    if kind == "email":
        return text.rlike(r"[A-Za-z]{2,24}$")
    if kind == "ip":
        return ~text.rlike(r"^([0-9A-Fa-f]{1,4})(?::\1)+$")
    if kind == "card":
        return luhn(text)
    return text.rlike(r"^\(?[2-9]") & ~_digits(text).rlike(r"^([0-9])\1+$")


def base_spans(text: Column) -> Column:
    """array<struct<kind int, start int, text, left, right string>> of the strict patterns."""
    every = []
    for i, kind in enumerate(KINDS):
        spans = F.filter(found_spans(text, STRICT[kind]), lambda s: _proper(kind, s["text"]))
        spans = F.transform(spans, lambda s: F.struct(F.lit(i).alias("kind"), *(s[c].alias(c) for c in ("start", "text", "left", "right"))))
        none = F.array().cast("array<struct<kind:int,start:int,text:string,left:string,right:string>>")
        every.append(F.when(F.contains(text, F.lit(NEEDS[kind])), spans).otherwise(none) if kind in NEEDS else spans)
    return F.concat(*every)


def _votes(span: Column, kind: str, loose: bool) -> Column:
    """A candidate with its votes and the features of its surroundings."""
    start, end = span["start"], span["start"] + F.length(span["text"])
    left, right = F.lower(span["left"]), F.lower(span["right"])
    announced = left.rlike(r"(?:^|[^a-z])(?:" + "|".join(GAZETTEER) + r")[^a-z]")
    other = left.rlike(r"(?:^|[^a-z])(?:" + "|".join(OTHER_NUMBERS) + r")[^a-z]")
    check = F.lit(1) if not loose else F.when(_plausible(kind, span["text"]), 1).otherwise(-1)
    word = F.when(other, -1).when(announced, 1).otherwise(0)
    edge = F.when(left.rlike(r"[\p{L}\p{N}]$") | right.rlike(r"^[\p{L}\p{N}]"), -1).otherwise(1)
    key = F.concat_ws(",", F.lit(KINDS.index(kind)), F.lit(0 if loose else 1), check, word, edge)
    near = lambda c, p: F.pmod(F.xxhash64(F.regexp_extract(c, p, 1)), F.lit(256))
    features = F.array(
        F.concat(F.lit(f"{kind} votes "), F.concat_ws(",", check, word, edge)), F.concat(F.lit(f"{kind} before "), near(left, r"(\p{L}+)[^\p{L}]*$")),
        F.concat(F.lit(f"{kind} after "), near(right, r"^[^\p{L}]*(\p{L}+)")), F.concat(F.lit(f"{kind} length "), F.least(F.length(span["text"]), F.lit(40))),
    )
    return F.struct(F.lit(KINDS.index(kind)).alias("kind"), start.alias("start"), end.alias("end"), F.lit(loose).alias("loose"), key.alias("key"), features.alias("features"))


def _free(loose: Column) -> Column:
    """The loose spans that overlap no strict one; strict ones are looked at in parts, of which few reach as far as the span."""
    end = lambda s: s["start"] + F.length(s["text"])
    ordered = F.array_sort(F.transform("strict", lambda b: F.struct(b["start"].alias("start"), end(b).alias("end"))))
    cut = lambda o: F.transform(F.sequence(F.lit(0), F.floor((F.size(o) - 1) / PART).cast("int")), lambda p: F.slice(o, p * PART + 1, PART))
    reach = lambda parts: F.transform(parts, lambda p: F.struct(F.get(p, F.lit(0))["start"].alias("start"), F.array_max(F.transform(p, lambda b: b["end"])).alias("end"), p.alias("spans")))
    over = lambda s, b: (b["start"] < end(s)) & (s["start"] < b["end"])
    kept = lambda found: bound(bound(ordered, lambda o: reach(cut(o))), lambda parts: F.filter(found, lambda s: ~F.exists(parts, lambda p: over(s, p) & F.exists(p["spans"], lambda b: over(s, b)))))
    return bound(loose, lambda found: F.when((F.size(found) > 0) & (F.size("strict") > 0), kept(found)).otherwise(found))


def candidates(documents: DataFrame) -> DataFrame:
    """doc_id, base spans and all candidates with their votes; texts are not kept."""
    rows = documents.select("doc_id", text_or_empty().alias("text")).withColumn("strict", base_spans(F.col("text")))
    every = []
    for i, kind in enumerate(KINDS):
        strict = F.filter("strict", lambda b: b["kind"] == i)
        every.append(F.transform(strict, lambda s: _votes(s, kind, False)))
        every.append(F.transform(_free(found_spans(F.col("text"), LOOSE[kind])), lambda s: _votes(s, kind, True)))
    base = F.transform("strict", lambda b: F.struct(b["kind"].alias("kind"), b["start"].alias("start"), (b["start"] + F.length(b["text"])).alias("end")))
    return rows.select("doc_id", base.alias("base"), F.concat(*every).alias("candidates"))


def reliabilities(counts: dict[tuple[int, ...], int], rounds: int = ROUNDS) -> dict[tuple[int, ...], float]:
    """Likelihood of each vote pattern by expectation-maximisation; each labeler has its own rates of yes, no and nothing in both classes."""
    if not counts:
        return {}
    likely = {p: 1 / (1 + math.exp(-sum(p))) for p in counts}
    for _ in range(rounds):
        share = (sum(n * likely[p] for p, n in counts.items()) + 1) / (sum(counts.values()) + 2)
        odds = {p: math.log(share / (1 - share)) for p in counts}
        for at in range(len(next(iter(counts)))):
            yes, no = {-1: 1.0, 0: 1.0, 1: 2.0}, {-1: 2.0, 0: 1.0, 1: 1.0}
            for p, n in counts.items():
                yes[p[at]] += n * likely[p]
                no[p[at]] += n * (1 - likely[p])
            for p in counts:
                odds[p] += math.log(yes[p[at]] / sum(yes.values())) - math.log(no[p[at]] / sum(no.values()))
        likely = {p: 1 / (1 + math.exp(-max(-30.0, min(30.0, o)))) for p, o in odds.items()}
    return likely


def find_personal_data(documents: DataFrame) -> DataFrame:
    """doc_id, base and spans: array<struct<kind, start, end>>, by kind and start."""
    found = cut_lineage(candidates(documents))
    rows = found.select(F.explode("candidates").alias("c")).select("c.*")
    counts: dict[int, dict[tuple[int, ...], int]] = {}
    # At most 3^4 patterns of each kind.
    for r in rows.groupBy("key").agg(F.count("*").alias("n")).collect():
        kind, *votes = map(int, r["key"].split(","))
        counts.setdefault(kind, {})[tuple(votes)] = r["n"]
    likely = {",".join(map(str, (k, *p))): v for k, own in counts.items() for p, v in reliabilities(own).items()}
    if not any(r.split(",")[1] == "0" for r in likely):
        return found.select("doc_id", "base", F.col("base").alias("spans"))
    chance = F.create_map(*(F.lit(x) for item in likely.items() for x in item))[F.col("key")]
    # At most 9 + 256 + 256 + 40 features of each kind.
    trained = rows.withColumn("p", chance).select("p", F.explode("features").alias("feature")).groupBy("feature").agg(F.sum("p").alias("yes"), F.sum(1 - F.col("p")).alias("no")).collect()
    yes, no, size = sum(r["yes"] for r in trained), sum(r["no"] for r in trained), len(trained)
    weights = {r["feature"]: math.log((r["yes"] + 1) / (yes + size)) - math.log((r["no"] + 1) / (no + size)) for r in trained}
    table = F.create_map(*(F.lit(x) for item in sorted(weights.items()) for x in item))
    prior = math.log((yes + 1) / (no + 1))
    odds = lambda c: F.aggregate(c["features"], F.lit(prior), lambda total, f: total + F.coalesce(table[f], F.lit(0.0)))
    more = F.transform(F.filter("candidates", lambda c: c["loose"] & (odds(c) > 0)), lambda c: F.struct(c["kind"].alias("kind"), c["start"].alias("start"), c["end"].alias("end")))
    return found.select("doc_id", "base", F.sort_array(F.concat("base", more)).alias("spans"))


def written(spans: str) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"], s["end"])), ",")


def digests(found: DataFrame) -> DataFrame:
    counts = [F.size(F.filter("base", lambda b: b["kind"] == i)).cast("long").alias(f"n_{kind}") for i, kind in enumerate(KINDS)]
    return found.select("doc_id", *counts, F.sha2(written("base"), 256).alias("base_sha256"), written("spans").alias("spans"))
