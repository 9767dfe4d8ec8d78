"""Exact removal of byte strings that a document of smaller id already has, by suffix arrays.

Every window of ``LENGTH`` bytes picks as its anchor the 16-byte gram of least hash in
it, so equal windows pick the same gram at the same place. Windows in a row with one
anchor form a span. A shared window holds the anchor and at least half of the rest on one side of
it. A first shuffle of hashes, packed by shard, of each span and of its anchor with either side
tells each document which of its spans a smaller document has whole and which share a
side with other spans of other documents. Only the latter need more: their distinct spans meet in
shards, where an induced-sorting suffix array and its permuted common prefixes find all
equal windows, byte by byte, and the least document of each.

Induced sorting classifies suffixes as smaller or larger than their successor, sorts
the leftmost-smaller substrings by one induction, sorts their names, and induces the
rest; buckets are filled in waves, each of which is one vector operation. Names are
sorted by rank doubling, which needs few rounds as no span is longer than 84 bytes.

A span is known by 96 bits, 32 each of its left side, its right side and all its bytes; spans that are whole in
a smaller document are judged by these, spans that are not byte by byte. A chance meeting of sides only
means that a span is compared for nothing.

Hot strings: equal spans of a batch are one entry before the shuffle, and only one
document of each distinct span takes part in a shard. A gram found in very many
distinct spans is the one case that can fill a shard.

Cases: a null text counts as empty; texts under ``LENGTH`` bytes lose nothing; rows of
one id do not remove from each other; rows with a null id neither lose nor take
anything; very long texts are read in pieces that overlap; an empty table gives no
rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from .common import release_memory, text_or_empty, tidy

LENGTH = 50
GRAM = 16
#: A shared window has so many bytes left of the anchor, or right of it.
SIDE = LENGTH - GRAM - (LENGTH - GRAM) // 2
PIECE_BYTES = 1 << 23
LEAST_SHARDS = 96
SHARD_BYTES = 64 << 20
#: Spans of about so many bytes are sorted at a time; a suffix takes about a hundred bytes meanwhile.
SORTED_BYTES = 1 << 20
U = np.uint64
BASE = 0x9E3779B97F4A7C15
INVERSE = pow(BASE, -1, 1 << 64)
RANGES = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
ENTRY = np.dtype([("left", "<u4"), ("right", "<u4"), ("whole", "<u4")])


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U(31))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(29))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(32))


def _powers(base: int, count: int) -> np.ndarray:
    steps = np.full(count, base, dtype=np.uint64)
    if count:
        steps[0] = 1
    return np.multiply.accumulate(steps)


class _Powers:
    up, down = np.zeros(0, np.uint64), np.zeros(0, np.uint64)

    @classmethod
    def get(cls, count: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls.up) < count:
            size = max(count, 2 * len(cls.up), 1 << 16)
            cls.up, cls.down = _powers(BASE, size), _powers(INVERSE, size)
        return cls.up, cls.down


def names(entry: np.ndarray) -> np.ndarray:
    """Spans by one number each, of all 96 bits."""
    return _mix(_mix(entry["left"].astype(U) | (entry["right"].astype(U) << U(32))) + entry["whole"].astype(U))


def spans(data: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(first window, last window, anchor, anchor hash, entry) of each span of a text's bytes."""
    parts = []
    for at in range(0, max(len(data) - LENGTH + 1, 0), PIECE_BYTES):
        piece = data[at : at + PIECE_BYTES + LENGTH - 1]
        up, down = _Powers.get(len(piece) + 1)
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((piece.astype(np.uint64) + U(1)) * up[: len(piece)], dtype=np.uint64)])
        grams = _mix((sums[GRAM:] - sums[:-GRAM]) * down[: len(piece) - GRAM + 1])
        low = U(0xFFFFFF)
        least, width, wide = (grams & ~low) | np.arange(len(grams), dtype=np.uint64), 1, LENGTH - GRAM + 1
        while 2 * width <= wide:
            least, width = np.minimum(least[:-width], least[width:]), 2 * width
        if wide > width:
            least = np.minimum(least[: width - wide], least[wide - width :])
        anchor = (least & low).astype(np.int64)
        change = np.flatnonzero(np.diff(anchor)) + 1
        first, last = np.concatenate([[0], change]), np.concatenate([change, [len(anchor)]]) - 1
        anchor = anchor[first]
        whole = _mix(_mix((sums[last + LENGTH] - sums[first]) * down[first]) + (anchor - first).astype(np.uint64))
        # A side that the span does not hold in full is shared with none but its equals.
        entry, end = np.zeros(len(anchor), ENTRY), last + LENGTH
        entry["whole"], rest = whole >> U(32), whole & U(0xFFFFFFFF)
        left, right = np.maximum(anchor - SIDE, first), np.minimum(anchor + GRAM + SIDE, end)
        entry["left"] = np.where(anchor - SIDE >= first, _mix((sums[anchor + GRAM] - sums[left]) * down[left]) >> U(32), rest)
        entry["right"] = np.where(anchor + GRAM + SIDE <= end, _mix((sums[right] - sums[anchor]) * down[anchor]) >> U(32), rest)
        parts.append((first + at, last + at, anchor + at, grams[anchor] >> U(16), entry))
    if not parts:
        none = np.zeros(0, np.int64)
        return none, none, none, none.astype(np.uint64), np.zeros(0, ENTRY)
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True))


def _bytes(text: str | None) -> np.ndarray:
    return np.frombuffer((text or "").encode("utf-8", "surrogatepass"), np.uint8)


def _parts(batches: Iterator[pa.RecordBatch], rows: int = 1024) -> Iterator[pa.RecordBatch]:
    """The batches in slices of few rows, so that a task holds few texts at a time."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def entries(rows: DataFrame, shards: int) -> DataFrame:
    """(shard, told, docs, packed): for each batch and shard the distinct spans with the least document.

    ``docs`` holds the documents of the entries, in order, and no others: with all of a batch in every shard it would
    grow with the number of shards. Rows with ``told`` set are for that document: spans that a smaller one of its batch has.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in range(0, batch.num_rows, 2048):
                some = batch.slice(part, 2048)
                ids, texts = some.column(0).to_pylist(), some.column(1).to_pylist()
                keep = sorted((d, t) for d, t in zip(ids, texts, strict=True) if d is not None)
                docs, grams, own = [], [], []
                for i, (_, text) in enumerate(keep):
                    _, _, _, g, e = spans(_bytes(text))
                    docs.append(np.full(len(g), i, np.uint16))
                    grams.append(g % U(shards))
                    own.append(e)
                if not docs:
                    continue
                d, g, e = np.concatenate(docs), np.concatenate(grams), np.concatenate(own)
                k = names(e)
                _, one, of = np.unique(k, return_index=True, return_inverse=True)  # rows go by id, so the first is the least
                ids = np.array([x for x, _ in keep], np.int64)
                later = np.flatnonzero(ids[d] > ids[d[one][of]])
                told = [(int(ids[i]), _packed(k[part])) for i, part in zip(*_groups(d[later], later), strict=True)]
                one = one[np.lexsort((d[one], g[one]))]
                d, g, packed = d[one], g[one], e[one]
                cuts = np.searchsorted(g, np.arange(shards + 1, dtype=np.uint64))
                full = [s for s in range(shards) if cuts[s] < cuts[s + 1]]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([*full, *(int(_mix(np.array([i]).astype(np.uint64))[0] % U(shards)) for i, _ in told)], pa.int32()),
                        pa.array([*([None] * len(full)), *(i for i, _ in told)], pa.int64()),
                        pa.array([*(packed_ids(ids[d[cuts[s] : cuts[s + 1]]]) for s in full), *(x for _, x in told)], pa.binary()),
                        pa.array([*(packed[cuts[s] : cuts[s + 1]].tobytes() for s in full), *([b""] * len(told))], pa.binary()),
                    ],
                    ["shard", "told", "docs", "packed"],
                )

    return rows.mapInArrow(tidy(run), "shard int, told bigint, docs binary, packed binary")


def packed_ids(ids: np.ndarray) -> bytes:
    """Rising ids: a bit for each that says whether it is another one than before, then the steps in as few bytes as the widest takes."""
    new = np.concatenate([[False], ids[1:] != ids[:-1]])
    steps = np.diff(ids[np.concatenate([[True], new[1:]])].view(U))  # modulo 2^64, so that no two ids are too far apart
    width = next(w for w in (1, 2, 4, 8) if not len(steps) or w == 8 or int(steps.max()) >> (8 * w) == 0)
    return len(ids).to_bytes(4, "little") + bytes([width]) + ids[:1].astype("<i8").tobytes() + np.packbits(new).tobytes() + steps.astype(f"<u{width}").tobytes()


def unpacked_ids(raw: bytes) -> np.ndarray:
    count, width = int.from_bytes(raw[:4], "little"), raw[4]
    at = 13 + -(-count // 8)
    new = np.unpackbits(np.frombuffer(raw[13:at], np.uint8), count=count)
    steps = np.frombuffer(raw[at:], f"<u{width}").astype(U)
    every = np.cumsum(np.concatenate([np.frombuffer(raw[5:13], "<u8").astype(U), steps]), dtype=U)
    return every[np.cumsum(new, dtype=np.int64)].view(np.int64)


def _groups(keys: np.ndarray, values: np.ndarray) -> tuple[list[int], list[np.ndarray]]:
    order = np.argsort(keys, kind="stable")
    keys, values = keys[order], values[order]
    cuts = np.flatnonzero(np.diff(keys)) + 1
    return keys[np.concatenate([[0], cuts])].tolist() if len(keys) else [], np.split(values, cuts) if len(keys) else []


def judge_shard(table: pa.Table) -> pa.Table:
    found = _judged(table)
    release_memory()
    return found


def _judged(table: pa.Table) -> pa.Table:
    """(doc_id, whole, inner): names of the spans that a smaller document has, and of those to be compared inside."""
    docs, own = [np.zeros(0, np.int64)], [np.zeros(0, ENTRY)]
    known: list[tuple[int, bytes]] = []
    for told, ids, packed in zip(*(table.column(c).to_pylist() for c in ("told", "docs", "packed")), strict=True):
        if told is not None:
            known.append((told, ids))
            continue
        docs.append(unpacked_ids(ids))
        own.append(np.frombuffer(packed, ENTRY))
    d, e = np.concatenate(docs), np.concatenate(own)
    del docs, own
    if not len(d):
        return _answers(known, [])
    order = np.lexsort((d, e["whole"], (e["left"].astype(U) << U(32)) | e["right"].astype(U)))
    d, e = d[order], e[order]
    del order
    new = _changes(e["left"]) | _changes(e["right"]) | _changes(e["whole"])
    of = np.cumsum(new) - 1
    one = np.flatnonzero(new)  # the least document of each span
    whole = d[one][of] < d
    inner = _in_several(e["left"][one], d[one])
    by = np.argsort(e["right"][one], kind="stable")
    inner[by] |= _in_several(e["right"][one][by], d[one][by])
    inner = inner[of] & ~whole
    hit = whole | inner
    d, k, whole = d[hit], names(e[hit]), whole[hit]
    return _answers(known, [(i, _packed(k[part][whole[part]]), _packed(k[part][~whole[part]])) for i, part in zip(*_groups(d, np.arange(len(d))), strict=True)])


def _changes(values: np.ndarray) -> np.ndarray:
    return np.concatenate([[True], values[1:] != values[:-1]])


def _in_several(side: np.ndarray, docs: np.ndarray) -> np.ndarray:
    """Which of these spans, in order of a side, share it with one of another document."""
    new = _changes(side)
    starts = np.flatnonzero(new)
    return (np.minimum.reduceat(docs, starts) != np.maximum.reduceat(docs, starts))[np.cumsum(new) - 1]


def _answers(known: list[tuple[int, bytes]], found: list[tuple[int, bytes, bytes]]) -> pa.Table:
    every = [*found, *((i, x, b"") for i, x in known)]
    return pa.table({"doc_id": pa.array([x[0] for x in every], pa.int64()), "whole": pa.array([x[1] for x in every], pa.binary()), "inner": pa.array([x[2] for x in every], pa.binary())})


def suffix_array(text: np.ndarray, depth: int) -> np.ndarray:
    """Suffixes in order of their first ``depth`` symbols at least; ``text`` holds small positive integers."""
    t = np.concatenate([text.astype(np.int64), [0]])
    n = len(t)
    rise = np.sign(np.diff(t))
    spot = np.where(rise != 0, np.arange(n - 1), n - 1)
    spot = np.minimum.accumulate(spot[::-1])[::-1]
    smaller = np.concatenate([np.concatenate([rise, [-1]])[spot] > 0, [True]])
    left = np.flatnonzero(smaller[1:] & ~smaller[:-1]) + 1
    counts = np.bincount(t)
    ends = np.cumsum(counts)
    starts = ends - counts
    symbols = np.flatnonzero(counts)
    code = t.astype(np.uint16)

    def spread(array: np.ndarray, heads: np.ndarray, found: np.ndarray, step: int) -> None:
        c = code[found]
        order = np.argsort(c, kind="stable")
        c, found = c[order], found[order]
        many = np.bincount(c, minlength=len(heads))
        rank = np.arange(len(c)) - np.repeat(np.cumsum(many) - many, many)
        array[heads[c] + step * rank] = found
        heads += step * many

    def induce(placed: np.ndarray) -> np.ndarray:
        order = np.full(n, -1, np.int64)
        own = code[placed]
        cut = np.concatenate([[0], np.cumsum(np.bincount(own, minlength=len(counts)))])
        heads = starts.copy()
        for c in symbols.tolist():
            done = starts[c]
            while done < heads[c]:
                wave, done = order[done : heads[c]], heads[c]
                wave = wave[wave > 0] - 1
                spread(order, heads, wave[~smaller[wave]], 1)
            wave = placed[cut[c] : cut[c + 1]]
            wave = wave[wave > 0] - 1
            spread(order, heads, wave[~smaller[wave]], 1)
        tails = ends - 1
        for c in symbols[::-1].tolist():
            done = ends[c] - 1
            while done > tails[c]:
                wave, done = order[tails[c] + 1 : done + 1][::-1], tails[c]
                wave = wave[wave > 0] - 1
                spread(order, tails, wave[smaller[wave]], -1)
            wave = order[starts[c] : heads[c]][::-1]
            wave = wave[wave > 0] - 1
            spread(order, tails, wave[smaller[wave]], -1)
        order[0] = n - 1
        return order

    by_first = left[np.argsort(code[left], kind="stable")]
    rough = induce(by_first)
    is_left = np.zeros(n, bool)
    is_left[left] = True
    sorted_left = rough[is_left[rough]]
    # Names: neighbours with the same substring up to the next leftmost-smaller suffix get the same one.
    following = np.concatenate([left[1:], [n - 1]])
    size = np.zeros(n, np.int64)
    size[left] = following - left + 1
    up, down = _Powers.get(n + 2)
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((t.astype(np.uint64) + U(1)) * up[:n], dtype=np.uint64)])
    mark = (sums[np.minimum(sorted_left + size[sorted_left], n)] - sums[sorted_left]) * down[sorted_left]
    fresh = np.concatenate([[True], (mark[1:] != mark[:-1]) | (size[sorted_left][1:] != size[sorted_left][:-1])])
    names = np.zeros(n, np.int64)
    names[sorted_left] = np.cumsum(fresh)
    reduced = names[left]
    reach = 1
    while reach < depth and len(reduced) and reduced.max() < len(reduced):
        second = np.concatenate([reduced[reach:], np.zeros(min(reach, len(reduced)), np.int64)])[: len(reduced)]
        pair = reduced * (len(reduced) + 1) + second
        _, reduced = np.unique(pair, return_inverse=True)
        reduced = reduced + 1
        reach *= 2
    final = left[np.argsort(reduced, kind="stable")]
    return induce(final)[1:]


def permuted_prefixes(text: np.ndarray, order: np.ndarray, length: int) -> np.ndarray:
    """In text order, how many first bytes each suffix shares with the one before it in ``order``, ``length`` at most."""
    before = np.full(len(text), -1, np.int64)
    before[order[1:]] = order[:-1]
    padded = np.concatenate([text, np.zeros(length + 8, text.dtype)]).astype(np.uint8)
    words = np.lib.stride_tricks.as_strided(padded[: len(padded) // 8 * 8], (len(text) + length, 8), (1, 1))
    words = np.ascontiguousarray(words).view("<u8").ravel()
    shared, alive = np.zeros(len(text), np.int32), np.flatnonzero(before >= 0)
    for at in range(0, length, 8):
        apart = words[alive + at] ^ words[before[alive] + at]
        # The lowest bit that differs lies in the first byte that does.
        shared[alive] = np.minimum(at + np.where(apart == 0, 8, np.bitwise_count((apart & -apart) - U(1)) // 8), length)
        alive = alive[apart == 0]
    return shared


def _repeats(docs: np.ndarray, first: np.ndarray, text: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(document, first byte) of the windows in these spans that a smaller document's span holds too."""
    lengths = np.fromiter(map(len, text), np.int64, len(text))
    data = np.frombuffer(b"\xff".join(text) + b"\xff", np.uint8)  # no UTF-8 text holds this byte
    begin = np.cumsum(lengths + 1) - lengths - 1
    order = suffix_array(data.astype(np.int64) + 1, LENGTH)
    same = permuted_prefixes(data, order, LENGTH)[order] >= LENGTH
    span = np.repeat(np.arange(len(text)), lengths + 1)[order]
    inside = order + LENGTH <= begin[span] + lengths[span]
    heads = np.flatnonzero(~same)
    owner = np.where(inside, docs[span], np.iinfo(np.int64).max)
    hit = inside & (np.minimum.reduceat(owner, heads)[np.cumsum(~same) - 1] < docs[span])
    s = span[hit]
    return docs[s], order[hit] - begin[s] + first[s]


def compare_shard(table: pa.Table) -> pa.Table:
    found = _compared(table)
    release_memory()
    return found


def _compared(table: pa.Table) -> pa.Table:
    """(doc_id, removed): windows of each document's spans that a smaller document has, as start and end bytes."""
    docs, first = table.column("doc_id").to_numpy(), table.column("first").to_numpy()
    offset, text = table.column("offset").to_numpy(), table.column("span").to_pylist()
    # The sides once more, with hashes of 64 bits: a chance meeting only means that a span is sorted for nothing.
    lefts = [hash(t[o - SIDE : o + GRAM]) if o >= SIDE else None for t, o in zip(text, offset.tolist(), strict=True)]
    rights = [hash(t[o : o + GRAM + SIDE]) if len(t) >= o + GRAM + SIDE else None for t, o in zip(text, offset.tolist(), strict=True)]
    held = np.zeros(len(text), bool)
    for found in (lefts, rights):
        owner: dict[int, int] = {}
        shared: set[int] = set()
        for doc, x in zip(docs.tolist(), found, strict=True):
            if x is not None and owner.setdefault(x, doc) != doc:
                shared.add(x)
        held |= np.fromiter((x in shared for x in found), bool, len(text))
    keep = np.flatnonzero(held).tolist()
    del owner, shared, lefts, rights
    empty = pa.table({"doc_id": pa.array([], pa.int64()), "removed": pa.array([], pa.binary())})
    if not keep:
        return empty
    # Equal windows have equal anchors, so whole grams are sorted together and nothing else has to be.
    keep.sort(key=lambda i: text[i][offset[i] : offset[i] + GRAM])
    grams = [text[i][offset[i] : offset[i] + GRAM] for i in keep]
    parts, at, filled = [], 0, 0
    for i in range(len(keep)):
        if filled >= SORTED_BYTES and grams[i] != grams[i - 1]:
            parts.append(keep[at:i])
            at, filled = i, 0
        filled += len(text[keep[i]]) + 1
    found = [_repeats(docs[part], first[part], [text[i] for i in part]) for part in [*parts, keep[at:]]]
    d, start = (np.concatenate([f[i] for f in found]) for i in range(2))
    if not len(d):
        return empty
    by = np.lexsort((start, d))
    d, start = d[by], start[by]
    # Windows in a row of one document are one range.
    new = np.concatenate([[True], (d[1:] != d[:-1]) | (start[1:] > start[:-1] + 1)])
    at = np.flatnonzero(new)
    ranges = np.stack([start[at], start[np.concatenate([at[1:], [len(start)]]) - 1] + LENGTH], axis=1).astype("<i8")
    d = d[at]
    cuts = np.concatenate([[0], np.flatnonzero(np.diff(d)) + 1, [len(d)]])
    return pa.table({"doc_id": pa.array(d[cuts[:-1]], pa.int64()), "removed": pa.array([ranges[a:b].tobytes() for a, b in zip(cuts[:-1], cuts[1:], strict=True)], pa.binary())})


def _packed(hashes: np.ndarray) -> bytes:
    """Of names the upper 48 bits, in six bytes each."""
    return (hashes >> U(16)).astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6].tobytes()


def _hashes(parts: list[bytes] | None) -> np.ndarray:
    raw = np.frombuffer(b"".join(parts or []), np.uint8).reshape(-1, 6)
    wide = np.zeros((len(raw), 8), np.uint8)
    wide[:, :6] = raw
    return wide.view("<u8").ravel()


def removals(documents: DataFrame, shards: int | None = None) -> DataFrame:
    """doc_id, n_bytes, ``kept`` and ``removed``: what is left of the text as UTF-8, and the ranges of bytes that go, in order and apart from each other."""
    spark = documents.sparkSession
    ship(spark)
    rows = documents.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    dealt = rows.repartition("doc_id")  # the one shuffle of texts; all three steps read it
    if shards is None:
        size = rows.agg(F.sum(F.octet_length("text").cast("long"))).first()[0] or 0
        shards = max(LEAST_SHARDS, size // SHARD_BYTES)
    judged = entries(dealt, shards).groupBy("shard").applyInArrow(judge_shard, "doc_id bigint, whole binary, inner binary")
    judged = judged.groupBy("doc_id").agg(F.collect_list("whole").alias("whole"), F.collect_list("inner").alias("inner"))
    known = dealt.join(judged, "doc_id", "left")

    def contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _parts(batches):
            found: list[tuple] = []
            for doc, text, parts in zip(*(batch.column(i).to_pylist() for i in (0, 1, 3)), strict=True):
                if text is None:
                    continue
                wanted = _hashes(parts)
                data = _bytes(text)
                first, last, anchor, g, e = spans(data)
                own = np.flatnonzero(np.isin(names(e) >> U(16), wanted))
                raw = data.tobytes()
                found += [(int(g[i] % U(shards)), doc, int(first[i]), int(anchor[i] - first[i]), raw[first[i] : last[i] + LENGTH]) for i in own]
            columns = list(zip(*found, strict=True)) if found else [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()), strict=True)], ["shard", "doc_id", "first", "offset", "span"])

    # A filter here would change the join, and texts would be dealt once more; texts that are not needed are nulls instead.
    asked = F.when(F.exists("inner", lambda x: F.length(x) > 0), F.col("text"))
    inside = known.select("doc_id", asked.alias("text"), "whole", "inner").mapInArrow(tidy(contexts), "shard int, doc_id bigint, first bigint, offset bigint, span binary")
    compared = inside.groupBy("shard").applyInArrow(compare_shard, "doc_id bigint, removed binary").groupBy("doc_id").agg(F.collect_list("removed").alias("compared"))

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _parts(batches):
            sizes, kept, gone = [], [], []
            for text, whole, compared in zip(*(batch.column(i).to_pylist() for i in (1, 2, 4)), strict=True):
                ranges, raw = [np.frombuffer(b"".join(compared or []), "<i8").reshape(-1, 2)], (text or "").encode("utf-8", "surrogatepass")
                wanted = _hashes(whole)
                if len(wanted):
                    first, last, _, _, e = spans(np.frombuffer(raw, np.uint8))
                    own = np.isin(names(e) >> U(16), wanted)
                    ranges.append(np.stack([first[own], last[own] + LENGTH], axis=1))
                out = union(np.concatenate(ranges)).tolist()
                edges = [0, *(x for r in out for x in r), len(raw)]
                sizes.append(len(raw))
                kept.append(b"".join(raw[a:b] for a, b in zip(edges[::2], edges[1::2], strict=True)))
                gone.append([{"start": a, "end": b} for a, b in out])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), pa.array(kept, pa.binary()), pa.array(gone, RANGES)], ["doc_id", "n_bytes", "kept", "removed"])

    return known.select("doc_id", "text", "whole", "inner").join(compared, "doc_id", "left").mapInArrow(tidy(merge), "doc_id bigint, n_bytes bigint, kept binary, removed array<struct<start:bigint,end:bigint>>")


def union(ranges: np.ndarray) -> np.ndarray:
    """Ranges in order, those that touch or overlap as one."""
    if not len(ranges):
        return ranges
    ranges = ranges[np.argsort(ranges[:, 0], kind="stable")]
    reach = np.maximum.accumulate(ranges[:, 1])
    new = np.concatenate([[True], ranges[1:, 0] > reach[:-1]])
    at = np.flatnonzero(new)
    return np.stack([ranges[at, 0], reach[np.concatenate([at[1:], [len(ranges)]]) - 1]], axis=1)


def digests(removed: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    gone = F.aggregate("removed", F.lit(0).cast("long"), lambda total, r: total + r["end"] - r["start"])
    return removed.select("doc_id", "n_bytes", gone.alias("n_removed"), F.size("removed").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))
