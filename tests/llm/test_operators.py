"""Each operator against brute force, an exact round trip, or held-out labels."""

import hashlib
import math
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from tilereach.llm import chat_format, decontaminate, license_scan, line_dedup, packing, pii, queries, simhash, suffix_dedup, toxicity, weighted_fingerprint
from tilereach.llm.common import table


@pytest.fixture(scope="session")
def texts(spark, sf_dir):
    return {r.doc_id: r.text for r in table(spark, sf_dir, "documents").collect()}


def test_line_dedup_equals_loops(spark, sf_dir, texts):
    sources = {r.doc_id: r.source for r in table(spark, sf_dir, "documents").collect()}
    sites = {}
    for i, t in texts.items():
        for line in t.split("\n"):
            sites.setdefault(line, set()).add(sources[i])
    for r in line_dedup.strip_boilerplate(table(spark, sf_dir, "documents"), 3).collect():
        lines = r.text.split("\n")
        gone = [x for x in lines if x and len(sites[x]) >= 3]
        if not any(x.strip(" \t\n\x0b\f\r") for x in lines if x not in gone):
            gone = []
        assert r.dedup.kept == "\n".join(x for x in lines if x not in gone) and r.dedup.n_removed == len(gone)


def test_pipeline_strips_boilerplate_that_outweighs_a_text(spark):
    import corpus_pipeline

    rows = [(i, "\n".join(["a very long line of boilerplate", "own"][: 1 + i % 2]), "en", f"s{i}", 1) for i in range(12)]
    found = corpus_pipeline.strip_lines(spark, spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long"), "")
    assert {r.doc_id: r.text for r in found.collect()} == {i: "own" if i % 2 else t for i, t, *_ in rows}


def test_license_scan(spark, sf_dir, texts):
    matcher = license_scan.Matcher(license_scan.TEMPLATES, 0.8)
    for text in [*list(texts.values())[:60], *license_scan.TEMPLATES.values(), "x\nReleased under the MIT License\ny", "Released under that MIT License."]:
        for _, a, b in license_scan.passages(text):
            own = license_scan.bigrams(text[a:b])
            best = max(((license_scan.dice(own, license_scan.bigrams(t)), n) for n, t in license_scan.TEMPLATES.items()), key=lambda x: x[0])
            found = matcher.best(text[a:b])
            assert (found is None) == (best[0] < 0.8) and (found is None or math.isclose(found[1], best[0]))
    rows = queries.op2_license_scan(spark, sf_dir).collect()
    assert {r.doc_id for r in rows if r.license == "MIT"} == {i for i, t in texts.items() if "Released under the MIT License." in t}


def test_published_licences_are_found_reflowed_edited_and_inside_prose():
    matcher, rng = license_scan.Matcher(license_scan.TEMPLATES, 0.8), random.Random(7)
    for name, text in license_scan.PUBLISHED.items():
        words = text.split()
        reflowed = "\n".join(" ".join(words[i : i + 9]) for i in range(0, len(words), 9))
        edited = words[:]
        for at in rng.sample(range(len(words)), len(words) // 25):
            edited[at] = "changed"
        prose = " ".join(rng.choices(["alpha", "beta", "gamma", "of", "the", "software"], k=60))
        for made in (reflowed, "Copyright 2020 Somebody\n\n" + reflowed + "\n\nint main;", prose + " " + " ".join(edited) + " " + prose):
            found = matcher.scan(made)
            # A notice that differs from another in a number only is as near to both.
            assert any(x[0].rsplit("-", 1)[0] == name.rsplit("-", 1)[0] or license_scan.dice(license_scan.bigrams(text), license_scan.bigrams(license_scan.TEMPLATES[x[0]])) > 0.7 for x in found), name
    assert [x[0] for x in matcher.scan("See below. Released under the MIT License. All other words here are not about that at all.")] == ["MIT reference"]
    assert matcher.scan("the software is provided to the people of the town by the council and the mayor of it") == []


def test_windows_are_those_of_the_slow_form():
    matcher, rng = license_scan.Matcher({"a": "one two three four five", "b": "two three four six seven eight"}, 0.8), random.Random(4)
    for _ in range(300):
        words = rng.choices("one two three four five six seven eight x y".split(), k=rng.randint(2, 14))
        best = 0.0
        for i in range(len(words)):
            for j in range(i + 2, len(words) + 1):
                own = license_scan.bigrams(" ".join(words[i:j]))
                best = max([best, *(license_scan.dice(own, license_scan.bigrams(t)) for t in ("one two three four five", "two three four six seven eight"))])
        found = matcher.scan(" ".join(words))
        assert bool(found) == (best >= 0.8) and (not found or max(x[1] for x in found) <= best + 1e-9)


def slow_tiles(text, item, least):
    used_t, used_i, total = set(), set(), 0
    while True:
        best = (0, 0, 0)
        for j in range(len(item)):
            for i in range(len(text)):
                n = 0
                while i + n < len(text) and j + n < len(item) and text[i + n] == item[j + n] and i + n not in used_t and j + n not in used_i:
                    n += 1
                if n > best[0]:
                    best = (n, i, j)
        n, i, j = best
        if n < least:
            return total
        used_t |= set(range(i, i + n))
        used_i |= set(range(j, j + n))
        total += n


@settings(max_examples=150, deadline=None)
@given(st.lists(st.sampled_from("abcd"), max_size=40), st.lists(st.sampled_from("abcd"), max_size=25))
def test_tiling_equals_the_slow_form(text, item):
    found = decontaminate.Benchmark([(1, " ".join(item))], 2).leaks(" ".join(text))
    assert sum(x[1] for x in found) == (slow_tiles(text, item, min(2, len(item))) if item else 0)


def test_leak_rows_equal_all_pairs(spark, sf_dir, texts, monkeypatch):
    """Every text against every item by the slow form, with short items too, in one block and in several."""
    words = lambda t: re.findall(r"\w+", t.lower())
    items = [(r.item_id, r.text) for r in table(spark, sf_dir, "benchmark").orderBy("item_id").limit(12).collect()] + [(900, "zweiundvierzig"), (901, "one two three"), (902, "")]
    held = {i: words(t) for i, t in items}
    picked = sorted(texts, key=lambda i: -max((len(set(words(texts[i])) & set(w)) for w in held.values()), default=0))[:25]
    rows = [(i, texts[i][:1500]) for i in picked] + [(-1, "so One, TWO three; zweiundvierzig!"), (-2, items[0][1] + " x " + items[1][1]), (-3, None)]
    expected = {(d, i): n for d, t in rows for i, w in held.items() if w and (n := slow_tiles(words(t or ""), w, min(5, len(w))))}
    docs, bench = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    for chars in (20_000_000, 400):
        monkeypatch.setattr(decontaminate, "BLOCK_CHARS", chars)
        found = decontaminate.leak_pairs(docs, bench).collect()
        assert {(r.doc_id, r.item_id): r.marked for r in found} == expected and len(found) == len(expected) >= 4


def test_reordered_passages_leak(spark, sf_dir):
    item = table(spark, sf_dir, "benchmark").orderBy(F.desc(F.length("text"))).first()
    words = item.text.split()
    half = len(words) // 2
    docs = spark.createDataFrame([(1, "start here " + " ".join(words[half:] + ["between"] + words[:half])), (2, "nothing to see")], "doc_id long, text string")
    rows = decontaminate.leak_pairs(docs, table(spark, sf_dir, "benchmark")).filter("contaminated").collect()
    assert {(r.doc_id, r.item_id) for r in rows} == {(1, item.item_id)} and rows[0].coverage > 0.9


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000))
def test_block_max_search_is_exact(seed):
    rng = random.Random(seed)
    vectors = [toxicity.unit({rng.randint(0, 20): rng.random() for _ in range(rng.randint(1, 5))}) for _ in range(rng.randint(1, 300))]
    query = toxicity.unit({rng.randint(0, 20): rng.random() for _ in range(4)})
    found = toxicity.BlockMaxIndex(vectors, 8).nearest(query, 5)
    expected = sorted((sum(w * v.get(t, 0) for t, w in query.items()) for v in vectors), reverse=True)
    assert np.allclose([s for s, _ in found], [s for s in expected if s > 0][:5])


def test_toxicity_rows_equal_all_pairs(spark, sf_dir, texts):
    """Every score again, from all cosines at once and document frequencies by loops."""
    docs = table(spark, sf_dir, "documents")
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    sets = {i: set(toxicity.term_counts(t)) for i, t in texts.items()}
    for term, at in model.terms.items():
        assert math.isclose(model.idf[at], math.log((1 + len(sets)) / (1 + sum(term in s for s in sets.values()))))
    vectors = {i: model.vector(t) for i, t in texts.items()}
    dense = lambda v: np.array([v.get(t, 0.0) for t in range(len(model.terms))])
    examples = np.array([dense(vectors[i]) for i in model.examples])
    assert len(model.terms) > 0 and len(examples) > 0
    rows = {r.doc_id: r for r in queries.op4_toxicity(spark, sf_dir).collect()}
    for i, v in vectors.items():
        near = sorted(((-s, k) for k, s in enumerate((examples @ dense(v)).round(12).tolist()) if s > 0))[: model.neighbours]
        weights = [1 / (1.1 - min(-s, 1.0)) for s, _ in near]
        raw = (sum(w * model.toxic[k] for w, (_, k) in zip(weights, near)) + model.prior) / (sum(weights) + 1)
        # Ties between neighbours may fall either way by a rounding of the cosine.
        tied = len(near) == model.neighbours and sum(abs(s + near[-1][0]) < 1e-9 for s in (examples @ dense(v)).tolist()) > sum(abs(x[0] - near[-1][0]) < 1e-9 for x in near)
        assert tied or math.isclose(rows[i].score, 1 / (1 + math.exp(-(model.slope * raw + model.offset))), abs_tol=1e-9)


def test_toxicity_on_held_out_labels(spark, sf_dir):
    bigger = sf_dir.replace("sf0.001", "sf0.01")
    rows = queries.op4_toxicity(spark, bigger).join(table(spark, bigger, "labels"), "doc_id").collect()
    held = [r for r in rows if r.held_out]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in rows)
    good, bad = [r.score for r in held if not r.toxic], [r.score for r in held if r.toxic]
    assert np.mean([[a > b or 0.5 * (a == b) for b in good] for a in bad]) > 0.8


def slow_simhash(text):
    words = re.findall(rb"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text).encode())
    shingles = [b" ".join(words[i : i + 4]) for i in range(max(1, len(words) - 3))] if words else []
    hashes = [xxhash.xxh64_intdigest(s, seed=42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_simhash_classes_equal_all_pairs(spark, sf_dir, texts):
    prints = {i: slow_simhash(t) for i, t in texts.items()}
    parent = {i: i for i in prints}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    ids = sorted(prints)
    for a in ids:
        for b in ids:
            if a < b and (prints[a] ^ prints[b]).bit_count() <= 4:
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    for r in queries.op5_simhash_near_dedup(spark, sf_dir).collect():
        assert r.fingerprint == f"{prints[r.doc_id]:016x}" and r.component_id == root(r.doc_id)


def test_masks_cover_every_pair_within_the_radius():
    masks = simhash.covering_masks(4)
    rng = random.Random(5)
    assert len(masks) == 31 and all(30 <= (m & (1 << 64) - 1).bit_count() <= 34 for m in masks)
    for _ in range(2000):
        change = sum(1 << p for p in rng.sample(range(64), 4))
        assert any(not m & change for m in masks)


def test_hot_buckets_are_dealt_in_blocks(spark):
    rng = random.Random(9)
    base = rng.getrandbits(63)
    prints = {base ^ sum(1 << p for p in rng.sample(range(63), rng.randint(0, 3))) for _ in range(150)}
    frame = spark.createDataFrame([(p,) for p in prints], "fingerprint long")
    whole, cells = (simhash.connected_components(simhash.links(frame, 4, n)).collect() for n in (8192, 8))
    assert sorted(whole) == sorted(cells)


def test_links_reach_over_the_highest_bit(spark):
    rng = random.Random(3)
    prints = np.array([0x00EA879A37CDFB0A, 0xA0EA878A37CDFF0A, 0x7000000000000000, 0x8000000000000001, *(rng.getrandbits(64) ^ (k % 2 << 63) for k in range(4)), 0xFFFFFFFFFFFFFFFF, 0x7FFFFFFFFFFFFFFF], np.uint64).view(np.int64)
    frame = spark.createDataFrame([(p,) for p in prints.tolist()], "fingerprint long")
    found = {frozenset(r) for r in simhash.links(frame, 4).collect()}
    expected = {frozenset((a, b)) for a in prints.tolist() for b in prints.tolist() if a < b and ((a ^ b) & (1 << 64) - 1).bit_count() <= 4}
    assert found == expected and len(found) >= 2


def test_near_duplicates_equal_all_pairs(spark):
    """Anagrams of one word set, edits of many sizes, a passage that many unlike texts share, and repeated texts."""
    rng = random.Random(8)
    words = [f"w{i}" for i in range(4000)]
    passage, made = rng.sample(words, 40), []
    for _ in range(12):
        base = rng.choices(words, k=rng.choice([3, 6, 30, 120, 300]))
        made.append(rng.sample(base, len(base)))
        for _ in range(6):
            edited = base[:]
            for at in rng.sample(range(len(base)), rng.randint(0, len(base) // 100 + 1)):
                edited[at] = rng.choice(words)
            made.append(edited + rng.choices(words, k=rng.randint(0, len(base) // 12)))
    made += [rng.choices(words, k=30) + passage for _ in range(40)] + [made[1], ["a"], [], ["b"] * 9]
    rows = [(i, " ".join(t)) for i, t in enumerate(made)]
    sets = {t: {tuple(w[i : i + 5]) for i in range(max(len(w) - 4, 1))} if (w := t.split()) else set() for _, t in rows}
    texts = sorted(sets)
    parent = {t: t for t in texts}

    def root(t):
        while parent[t] != t:
            t = parent[t]
        return t

    for a in texts:
        for b in texts:
            if a < b and sets[a] and sets[b] and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                parent[root(a)] = root(b)
    classes = {}
    for i, t in rows:
        classes.setdefault(root(t), []).append(i)
    kept = simhash.keep_one_of_each(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted(r.doc_id for r in kept) == sorted(map(min, classes.values())) and len(kept) < len(texts) - 10


def test_a_pair_hidden_behind_an_unlike_text_of_its_word_set_is_found(spark):
    rng = random.Random(6)
    base = [f"w{i}" for i in range(100)]
    swapped = [*base[:50], base[51], base[50], *base[52:]]
    for seed in range(4):
        unlike = [" ".join(random.Random(seed * 10 + k).sample(base, 100)) for k in range(6)]
        rows = list(enumerate([" ".join(base), " ".join(swapped), *unlike]))
        rng.shuffle(rows)
        kept = simhash.keep_one_of_each(spark.createDataFrame(rows, "doc_id long, text string")).collect()
        assert sorted(r.doc_id for r in kept) == [0, 2, 3, 4, 5, 6, 7]


def luhn(d):
    total = 0
    for i, c in enumerate(reversed(d)):
        x = int(c) * (1 + i % 2)
        total += x - 9 if x > 9 else x
    return total % 10 == 0


BASE = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def base_spans(text):
    def fits(kind, s):
        d = re.sub("[^0-9]", "", s)
        return {"email": True, "ip": kind != "ip" or all(int(p) <= 255 for p in s.split(".")), "card": 13 <= len(d) <= 19 and luhn(d), "phone": 9 <= len(d) <= 15}[kind]

    return [f"{k}:{m.start()}:{m.end()}" for k, p in BASE.items() for m in re.finditer(p, text) if fits(k, m[0])]


def test_personal_data_equals_the_patterns(spark, texts):
    rng = random.Random(2)
    made = ["".join(rng.choice(["1", "23", "4390698575873170", " ", "-", ".", "@", "a", "b.c", "+", "(", ")", "é", "255", "_"]) for _ in range(60)) for _ in range(150)]
    hand = ["a@b.c_d@e.f x@y.z@q.r", "1.2.3.4.5.6.7.8 999.1.1.1 001.02.3.4", "x" * 60_000 + "@a.b", "1" * 40_000, "1 " * 20_000, "a." * 20_000 + "@b.c", "99999999999999999999.1.1.1", "mail bob (at) example (dot) com or phone 988-555-1234"]
    rows = [*texts.items(), *((10_000 + i, t) for i, t in enumerate([*made, *hand]))]
    found = {r.doc_id: r for r in pii.digests(pii.find_personal_data(spark.createDataFrame(rows, "doc_id long, text string"))).collect()}
    for i, t in rows:
        base = base_spans(t)
        assert found[i].base_sha256 == hashlib.sha256(",".join(base).encode()).hexdigest(), t[:80]
        assert set(base) <= set(found[i].spans.split(",")) | {""} and found[i].n_card == sum(b.startswith("card") for b in base)
    assert "email:5:31" in found[rows[-1][0]].spans


def test_many_matches_in_one_text(spark):
    """Work grows with the text, not with its square; places and surroundings are those of the whole text."""
    text = " ".join(f"10.0.{i % 256}.{i % 7} +4912345{i:05d} bob{i} (at) mail (dot) org" for i in range(4000))
    row = pii.digests(pii.find_personal_data(spark.createDataFrame([(1, text)], "doc_id long, text string"))).first()
    assert row.base_sha256 == hashlib.sha256(",".join(base_spans(text)).encode()).hexdigest() and row.n_ip == 4000
    found = spark.createDataFrame([(text,)], "text string").select(pii.found_spans(F.col("text"), pii.STRICT["ip"]).alias("s")).first().s
    for s in found[:: 97]:
        assert text[s.start : s.start + len(s.text)] == s.text and s.left == text[max(0, s.start - 48) : s.start] and s.right == text[s.start + len(s.text) :][:48]


def test_votes_are_weighed_by_reliability():
    """Two labelers agree in most patterns, the third votes at random; the likelihood follows the two."""
    counts = {(1, 1, 1): 400, (1, 1, -1): 400, (-1, -1, 1): 300, (-1, -1, -1): 300, (1, -1, 1): 10, (-1, 1, -1): 10}
    likely = pii.reliabilities(counts)
    assert min(likely[1, 1, 1], likely[1, 1, -1]) > 0.95 and max(likely[-1, -1, 1], likely[-1, -1, -1]) < 0.05


@settings(max_examples=200, deadline=None)
@given(st.integers(2, 60), st.lists(st.integers(1, 60), max_size=50))
def test_best_fit_decreasing_equals_the_slow_form(window, lengths):
    lengths = [1 + n % window for n in lengths]
    free = []
    for n in sorted(lengths, reverse=True):
        fits = [c for c in free if c >= n]
        if fits:
            free.remove(min(fits))
        free.append((min(fits) if fits else window) - n)
    filled = {}
    for length, a, b, first, offset in packing.best_fit_decreasing({n: lengths.count(n) for n in set(lengths)}, window):
        for k in range(b - a):
            filled.setdefault(first + k, []).append((offset, length))
    for parts in filled.values():
        assert [o for o, _ in sorted(parts)] == np.cumsum([0, *(n for _, n in sorted(parts))])[:-1].tolist()
    assert sorted(window - sum(n for _, n in p) for p in filled.values()) == sorted(free)


def test_added_tokens_in_text_have_the_ids_of_tokenizers():
    from tilereach import _tokenizer_assets
    from tokenizers import Tokenizer

    tokenizer, encode = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")), packing.encoder(_tokenizer_assets.path(packing.VOCABULARY))
    for text in ("a <|endoftext|> b", "<|endoftext|><|endoftext|>\nx", "a<|endoftext|>b <|endoftext", "plain  text"):
        assert encode(text) == tokenizer.encode(text, add_special_tokens=False).ids


def test_long_runs_have_the_ids_of_tokenizers():
    from tilereach import _tokenizer_assets
    from tokenizers import Tokenizer

    tokenizer, encode = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")), packing.encoder(_tokenizer_assets.path(packing.VOCABULARY))
    for text in (" " * 2_000_000, "a" * 300_000, "x" + " \n" * 400_000 + "y", "9" * 100_000, "." * 100_000, "<|endoftext|>" + "\t" * 5_000):
        assert encode(text) == tokenizer.encode(text, add_special_tokens=False).ids


def test_packing_holds_every_id_once(spark, sf_dir, texts):
    from tilereach import _tokenizer_assets
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    ids = {i: [*tokenizer.encode(t, add_special_tokens=False).ids, 0] for i, t in texts.items()}
    rows = queries.op7_packing(spark, sf_dir).collect()
    seen, sequences = {i: 0 for i in ids}, {}
    for r in sorted(rows, key=lambda r: (r.doc_id, r.start)):
        assert r.start == seen[r.doc_id] and r.doc_tokens == len(ids[r.doc_id])
        assert r.ids_crc32 == zlib.crc32(np.array(ids[r.doc_id][r.start : r.start + r.length], "<u4").tobytes())
        seen[r.doc_id] += r.length
        sequences.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert all(seen[i] == len(x) for i, x in ids.items())
    assert sorted(sequences) == list(range(len(sequences)))
    for parts in sequences.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 1024
    assert sum(map(len, ids.values())) / 1024 / len(sequences) > 0.98


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(1, 4), min_size=1, max_size=120))
def test_suffix_array_is_sorted(symbols):
    assert suffix_dedup.suffix_array(np.array(symbols), 1000).tolist() == sorted(range(len(symbols)), key=lambda i: symbols[i:])


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(97, 99), min_size=1, max_size=200), st.integers(1, 60))
def test_permuted_prefixes_are_lengths(symbols, most):
    data = np.array(symbols, np.uint8)
    order = np.array(sorted(range(len(symbols)), key=lambda i: symbols[i:]))
    found = suffix_dedup.permuted_prefixes(data, order, most)
    for one, two in zip(order, order[1:]):
        n = 0
        while n < most and max(one, two) + n < len(symbols) and symbols[one + n] == symbols[two + n]:
            n += 1
        assert found[two] == n
    assert found[order[0]] == 0


def test_suffix_dedup_equals_loops(spark, texts):
    rows = list(texts.items())
    base = rows[3][1][:400]
    rows += [(10**6, base[20:69]), (10**6 + 1, base[20:70]), (10**6 + 2, "zz" + base[20:75] + "yy" + base[100:160]), (10**6 + 3, "a" * 500), (10**6 + 4, "b" + "a" * 60 + "c"), (10**6 + 5, "é" * 40), (10**6 + 6, "xé" + "é" * 30), (10**6 + 7, "q" * 200), (10**6 + 7, "q" * 200), (None, base)]
    least = {}
    for i, t in rows:
        raw = t.encode()
        for s in range(len(raw) - 49 if i is not None else 0):
            least[raw[s : s + 50]] = min(i, least.get(raw[s : s + 50], i))
    expected = []
    for i, t in rows:
        raw, gone = t.encode(), np.zeros(len(t.encode()), bool)
        for s in range(len(raw) - 49 if i is not None else 0):
            if least[raw[s : s + 50]] < i:
                gone[s : s + 50] = True
        kept = np.frombuffer(raw, np.uint8)[~gone].tobytes()
        expected.append((i, len(raw), int(gone.sum()), int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum()), hashlib.sha256(kept).hexdigest()))
    found = suffix_dedup.digests(suffix_dedup.removals(spark.createDataFrame(rows, "doc_id long, text string"), 7)).collect()
    assert sorted(map(str, map(tuple, found))) == sorted(map(str, expected)) and any(e[2] for e in expected)


@settings(max_examples=4, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 3), st.sampled_from(["user", "assistant", "a b", "=x", ""]), st.lists(st.sampled_from(["<|im_end|>", "<|im_start|>", "<\\|im_end|>", "\\", "<", "|", "\n", "im_end|>", "é", "ok"]), max_size=8).map("".join)), max_size=30))
def test_chat_round_trip(spark, turns):
    rows = [(c, i, r, t) for i, (c, r, t) in enumerate(turns)]
    found = chat_format.format_conversations(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()
    for f in found:
        own = [(r, t) for c, _, r, t in rows if c == f.conv_id]
        assert f.intact and [(p.role, p.text) for p in f.parsed] == own
        assert f.formatted.count("<|im_end|>") == f.formatted.count("<|im_start|>") == len(own)
        at, taken = 0, []
        for m in f.loss_mask:
            taken.append(f.formatted[at + m.skip : at + m.skip + m.take])
            at += m.skip + m.take + m.then_skip
        assert at == len(f.formatted)
        assert [re.sub(r"<\\(\\*)\|(im_start|im_end)\|>", r"<\1|\2|>", x) for x in taken if x] == [t for r, t in own if r == "assistant" and t]


def test_fingerprints_of_edits(spark, sf_dir, texts):
    rows = {r.doc_id: r for r in queries.op10_weighted_fingerprint(spark, sf_dir).collect()}
    ids = sorted(texts)
    for at, i in enumerate(ids):
        text, following = texts[i], texts[ids[(at + 1) % len(ids)]]
        half = len(text) // 2
        edited = text[: len(text) - half] + following[:half]
        assert rows[i].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest() and rows[i].n_chars == len(text)
    by_text = {}
    for i, t in texts.items():
        by_text.setdefault(t, set()).add(rows[i].fingerprint)
    assert all(len(v) == 1 for v in by_text.values())
    assert abs(np.mean([r.near_edited for r in rows.values()]) - 1 / 3) < 0.08 and np.mean([r.near_next for r in rows.values()]) < 0.05


def test_likeness_estimates_generalised_jaccard(spark):
    rng = random.Random(4)
    one, two = {w: rng.randint(1, 6) for w in range(40)}, {w: rng.randint(1, 6) for w in range(20, 60)}
    text = lambda bag: " ".join(f"w{w}" for w, n in bag.items() for _ in range(n))
    rows = weighted_fingerprint.fingerprints(spark.createDataFrame([(1, text(one)), (2, text(two))], "doc_id long, text string"), samples=256, shingle_words=1).orderBy("doc_id").collect()
    a, b = ([r.fingerprint[i : i + 8] for i in range(0, 2048, 8)] for r in rows)
    expected = sum(min(one.get(w, 0), two.get(w, 0)) for w in range(60)) / sum(max(one.get(w, 0), two.get(w, 0)) for w in range(60))
    assert abs(np.mean([x == y for x, y in zip(a, b)]) - expected) < 0.1


def test_pipeline(spark, sf_dir, texts):
    import corpus_pipeline

    docs, kept = table(spark, sf_dir, "documents"), []
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf_dir)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        kept.append({r.doc_id: r.text for r in docs.collect()})
        docs = spark.createDataFrame(docs.collect(), docs.schema)
    assert set(kept[1]) == set(kept[0]) <= set(texts) and set(kept[3]) <= set(kept[2]) <= set(kept[1])
    assert len(set(kept[2].values())) == len(kept[2]) and set(kept[1].values()) >= set(kept[2].values())
    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, sf_dir)
    assert {r.doc_id for r in pieces.select("doc_id").distinct().collect()} == set(kept[3])
