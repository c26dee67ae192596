"""Removal of long repeated byte strings by distributed suffix sorting with a difference cover.

Only suffixes that can share their first ``length`` bytes with another need a common order. Every
window of ``length`` bytes is therefore named by its anchor, the leftmost smallest hash among the
windows' grams: equal windows have equal anchors at equal offsets. Runs of windows with one anchor
are the units of work. Anchors that occur once cannot repeat and drop out; units whose whole bytes
occur twice are settled by a count; what remains, the surroundings of every difference between
repeats, is dealt out by anchor and sorted block by block: the suffixes at positions 1 and 2 modulo 3
are sorted by triples, named, and the names sorted recursively; the suffixes at positions 0 are
sorted by their first byte and the rank behind it and merged in; then neighbours in the sorted order
are compared over ``length`` bytes. Anchors with more distinct units than a block may hold are
counted window by window instead, with partial sums before the shuffle, so no task grows with a group.

Defined results: texts are UTF-8 bytes, null counts as empty; matches never cross documents, overlaps
and matches inside one document count, and strings are judged on the input. Repeated rows are
documents of their own. ``kept`` is binary since a cut may split a character. Output columns replace
input columns of the same name. An empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corecomm.llm.batches import small_batches, text_udf, tidy
from corecomm.plans.scratch import is_small, materialise

#: Bytes of an anchor: shorter shared passages, which can't hold a match, then drop out at once.
GRAM = 128
#: Bytes of distinct units that one block of suffixes may hold.
BLOCK_BYTES = 1_500_000
PIECE_BYTES = 1 << 20
BROADCAST_ROWS = 1_000_000
_U = np.uint64
_POS_BITS = 28


def _byte_table() -> np.ndarray:
    x = np.arange(1, 257, dtype=np.uint64) * _U(0x9E3779B97F4A7C15)
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    return (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)


_BYTES = _byte_table()


def gram_of(length: int) -> int:
    """Anchor size for matches of ``length`` bytes: a power of two, ``GRAM`` at most, that leaves windows of several grams."""
    return min(GRAM, 1 << (length * 2 // 3).bit_length() - 1)


def gram_hashes(data: np.ndarray, size: int) -> np.ndarray:
    """64-bit hashes of the ``size`` bytes from every position."""
    h, span = _BYTES[data], 1
    while span < size:
        h = h[:-span] * _U(0xD1B54A32D192ED03 + 2 * span) + h[span:]
        span *= 2
    h = (h ^ (h >> _U(32))) * _U(0xBF58476D1CE4E5B9)
    return h ^ (h >> _U(29))


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each ``width`` consecutive values."""
    n = len(x)
    rows = -(-n // width)
    padded = np.full(rows * width, ~_U(0))
    padded[:n] = x
    grid = padded.reshape(rows, width)
    ahead = np.minimum.accumulate(grid, axis=1).ravel()
    behind = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[: n - width + 1], ahead[width - 1 : n])


def units(data: np.ndarray, starts: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs of windows with one anchor: (document, first window, last window, anchor position, anchor hash).

    ``starts`` has the first byte of each document and the end of the last; positions count from its document's start.
    """
    empty = np.empty(0, np.int64)
    if len(data) < length:
        return empty, empty, empty, empty, empty
    size = gram_of(length)
    gram = gram_hashes(data, size)
    packed = (gram & ~_U((1 << _POS_BITS) - 1)) | np.arange(len(gram), dtype=np.uint64)
    anchor = (sliding_min(packed, length - size + 1) & _U((1 << _POS_BITS) - 1)).astype(np.int64)
    doc = np.repeat(np.arange(len(starts) - 1), np.diff(starts))[: len(anchor)]
    whole = np.arange(len(anchor)) + length <= starts[1:][doc]
    change = np.ones(len(anchor), bool)
    change[1:] = (anchor[1:] != anchor[:-1]) | (doc[1:] != doc[:-1])
    first = np.flatnonzero(change & whole)
    edge = np.flatnonzero(np.concatenate((change[1:] | ~whole[1:], [True])) & whole)
    base = starts[doc[first]]
    return doc[first], first - base, edge - base, anchor[first] - base, gram[anchor[first]].view(np.int64)


def _units_udf(length: int):
    @text_udf("array<struct<anchor:long,unit:long,lo:int,hi:int>>")
    def split(texts: pa.Array) -> pa.Array:
        raw = texts.fill_null("").cast(pa.large_binary())
        ends = np.frombuffer(raw.buffers()[1], np.int64)[raw.offset : raw.offset + len(raw) + 1]
        body = np.frombuffer(raw.buffers()[2] or b"", np.uint8)
        cols: list[list] = [[], [], [], []]
        counts = np.zeros(len(raw) + 1, np.int64)
        i = 0
        while i < len(raw):
            j = max(i + 1, int(np.searchsorted(ends, ends[i] + PIECE_BYTES, "right")) - 1)
            j = min(j, len(raw))
            data = body[ends[i] : ends[j]]
            doc, lo, hi, at, h = units(data, ends[i : j + 1] - ends[i], length)
            base = (ends[i:j] - ends[i])[doc]
            view, digest = memoryview(data), xxhash.xxh3_64_intdigest
            unit = np.fromiter((digest(view[a:b], s) for a, b, s in zip((base + lo).tolist(), (base + hi + length).tolist(), (at - lo).tolist())), np.uint64, len(lo))
            for c, v in zip(cols, (h, unit.view(np.int64), lo.astype(np.int32), hi.astype(np.int32))):
                c.append(v)
            counts[i + 1 : j + 1] = np.bincount(doc, minlength=j - i)
            i = j
        tidy()
        types = (np.int64, np.int64, np.int32, np.int32)
        flat = [pa.array(np.concatenate(c) if c else np.empty(0, t)) for c, t in zip(cols, types)]
        return pa.ListArray.from_arrays(pa.array(np.cumsum(counts), pa.int32()), pa.StructArray.from_arrays(flat, ["anchor", "unit", "lo", "hi"]))

    return split


def suffix_order(s: np.ndarray) -> np.ndarray:
    """Order of all suffixes of ``s`` (values 1 and up, under 2**21) by the difference cover {1, 2} modulo 3."""
    n = len(s)
    if n < 4:
        return np.array(sorted(range(n), key=lambda i: s[i:].tolist()), np.int64)
    x = np.concatenate((s.astype(np.int64), np.zeros(3, np.int64)))
    sample = np.concatenate((np.arange(1, n + (n % 3 == 1), 3), np.arange(2, n, 3)))
    n1 = len(range(1, n + (n % 3 == 1), 3))
    if n % 3 == 1:
        x = np.concatenate((x, np.zeros(2, np.int64)))
    key = (x[sample] << 42) | (x[sample + 1] << 21) | x[sample + 2]
    order = np.argsort(key, kind="stable")
    sorted_key = key[order]
    name = np.empty(len(sample), np.int64)
    name[order] = np.cumsum(np.concatenate(([1], (sorted_key[1:] != sorted_key[:-1]).astype(np.int64))))
    if name.max(initial=0) < len(sample):
        order = suffix_order(name)
    rank = np.zeros(n + 5, np.int64)
    rank[sample[order]] = np.arange(1, len(sample) + 1)
    by_rank = sample[order]
    by_rank = by_rank[by_rank < n]
    zero = np.arange(0, n, 3)
    zero = zero[np.argsort((x[zero] << 22) | rank[zero + 1], kind="stable")]
    one, two = by_rank[by_rank % 3 == 1], by_rank[by_rank % 3 == 2]
    pair = lambda i: (x[i] << 22) | rank[i + 1]
    triple = lambda i: (x[i] << 43) | (x[i + 1] << 22) | rank[i + 2]
    z1, z2, k1, k2 = pair(zero), triple(zero), pair(one), triple(two)
    out = np.empty(n, np.int64)
    out[np.arange(len(zero)) + np.searchsorted(k1, z1) + np.searchsorted(k2, z2)] = zero
    before = np.empty(len(by_rank), np.int64)
    is_one = by_rank % 3 == 1
    before[is_one], before[~is_one] = np.searchsorted(z1, k1), np.searchsorted(z2, k2)
    out[np.arange(len(by_rank)) + before] = by_rank
    return out


def repeated_starts(blocks: list[bytes], length: int) -> list[np.ndarray]:
    """For each block of bytes, the positions whose next ``length`` bytes also start elsewhere in any of the blocks."""
    text = np.frombuffer(b"\0".join(blocks) + b"\0" * 8, np.uint8)
    sizes = np.array([len(b) for b in blocks])
    begin = np.concatenate(([0], np.cumsum(sizes + 1)))[:-1]
    inside = np.zeros(len(text), bool)
    for b, n in zip(begin, sizes):
        inside[b : b + max(0, n - length + 1)] = True
    order = suffix_order(text[: int(begin[-1] + sizes[-1])].astype(np.int64) + 1)
    order = order[inside[order]]
    eight = text[:-7].astype(np.uint64)
    for i in range(1, 8):
        eight = eight | (text[i : len(text) - 7 + i].astype(np.uint64) << _U(8 * i))
    alive = np.arange(len(order) - 1)
    steps = [*range(0, length - 7, 8), *([length - 8] if length % 8 else [])]
    for off in steps:
        if not len(alive):
            break
        alive = alive[eight[order[alive] + off] == eight[order[alive + 1] + off]]
    hit = np.zeros(len(text), bool)
    hit[order[alive]] = hit[order[alive + 1]] = True
    return [np.flatnonzero(hit[b : b + n]) for b, n in zip(begin, sizes)]


def _runs(starts: np.ndarray) -> Iterator[tuple[int, int]]:
    if len(starts):
        cut = np.flatnonzero(np.diff(starts) > 1)
        yield from zip(starts[np.concatenate(([0], cut + 1))].tolist(), starts[np.concatenate((cut, [len(starts) - 1]))].tolist())


def _sorter(length: int):
    """Sorts rows (anchor, n, h1, h2, lo, bytes), ordered by anchor, block by block; gives the repeated runs of units seen once."""

    def settle(rows: list[tuple]) -> Iterator[tuple]:
        found = repeated_starts([r[5] for r in rows], length)
        for (_, n, h1, h2, lo, _), starts in zip(rows, found):
            if n == 1:
                for a, b in _runs(starts):
                    yield h1, h2, lo + a, lo + b + length

    def sort(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size = 0
        def flush(rows: list[tuple]) -> pa.RecordBatch:
            out = list(settle(rows)) if rows else []
            cols = list(zip(*out)) if out else [[], [], [], []]
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32())
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], ["h1", "h2", "a", "b"])
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns)):
                if size > BLOCK_BYTES // 3 and held[-1][0] != row[0]:
                    yield flush(held)
                    held, size = [], 0
                    tidy()
                held.append(row)
                size += len(row[5]) + 1
        yield flush(held)
        tidy()

    return sort


def _cut_udf():
    @text_udf("array<binary>")
    def cut(texts: pa.Array, wants: pa.Array) -> pa.Array:
        out = []
        for t, w in zip(texts, wants):
            data = (t.as_py() or "").encode("utf-8", "surrogatepass")
            out.append([data[x["lo"] : x["end"]] for x in w.as_py()])
        return pa.array(out, pa.list_(pa.binary()))

    return cut


def _windows_udf(length: int):
    @text_udf("array<binary>")
    def windows(parts: pa.Array) -> pa.Array:
        return pa.array([[xxhash.xxh3_128_digest(p[i : i + length]) for i in range(len(p) - length + 1)] for p in parts.to_pylist()], pa.list_(pa.binary()))

    return windows


def _remove_udf():
    @text_udf("kept binary, n_bytes long, n_removed long, n_spans long")
    def remove(texts: pa.Array, spans: pa.Array) -> pa.Array:
        kept, size, gone, runs = [], [], [], []
        for t, sp in zip(texts, spans):
            data, at, parts, n = (t.as_py() or "").encode("utf-8", "surrogatepass"), 0, [], 0
            end = None
            for x in sorted(((x["a"], x["b"]) for x in sp.as_py() or [])):
                if end is None or x[0] > end:
                    if end is not None:
                        at = end
                    parts.append(data[at : x[0]])
                    n, end = n + 1, x[1]
                else:
                    end = max(end, x[1])
            rest = b"".join(parts) + data[end if end is not None else 0 :]
            kept.append(rest)
            size.append(len(data))
            gone.append(len(data) - len(rest))
            runs.append(n)
        return pa.StructArray.from_arrays([pa.array(kept, pa.binary()), *(pa.array(x, pa.int64()) for x in (size, gone, runs))], ["kept", "n_bytes", "n_removed", "n_spans"])

    return remove


def _texts(docs: DataFrame, text_col: str) -> DataFrame:
    t = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.xxhash64(t).alias("h1"), F.xxhash64(F.lit(1), t).alias("h2"), t.alias("text"))


def repeated_spans(docs: DataFrame, length: int = 400, text_col: str = "text") -> DataFrame:
    """(h1, h2, a, b): byte spans, by the two hashes of the text, that strings of ``length`` bytes found elsewhere cover."""
    if length < 48:
        raise ValueError("length must be at least 48 bytes")
    small_batches(docs.sparkSession)
    texts = _texts(docs, text_col)
    each = texts.select("h1", "h2", _units_udf(length)(F.col("text")).alias("us")).select("h1", "h2", F.explode("us").alias("u")).select("h1", "h2", "u.anchor", "u.unit", "u.lo", "u.hi")
    all_units = materialise(each, "units")
    twice = materialise(all_units.groupBy("anchor").agg(F.count("*").alias("n")).where("n > 1").select("anchor"), "twice")
    # equal units collapse before the shuffle, which goes by anchor and unit: an anchor with many units is spread over tasks
    kind = [F.count("*").alias("n"), F.min(F.struct("h1", "h2", "lo", "hi")).alias("at")]
    if is_small(twice, BROADCAST_ROWS):
        kinds = all_units.join(F.broadcast(twice), "anchor", "left_semi").groupBy("anchor", "unit").agg(*kind)
    else:
        kinds = all_units.groupBy("anchor", "unit").agg(*kind).join(twice, "anchor", "left_semi")
    kinds = materialise(kinds, "kinds")
    settled = all_units.join(kinds.where("n > 1").select("anchor", "unit"), ["anchor", "unit"], "left_semi").select("h1", "h2", F.col("lo").alias("a"), (F.col("hi") + length).alias("b"))
    mixed = kinds.groupBy("anchor").agg(F.count("*").alias("kinds"), F.min("n").alias("least"), F.sum(F.col("at.hi") - F.col("at.lo") + length + 1).alias("size")).where("kinds > 1 and least = 1")
    mixed = materialise(mixed.select("anchor", "size"), "mixed")
    mixed = F.broadcast(mixed) if is_small(mixed, BROADCAST_ROWS) else mixed
    work = materialise(kinds.join(mixed, "anchor").select("anchor", "n", "size", "at.h1", "at.h2", "at.lo", (F.col("at.hi") + length).alias("end")), "work")
    wants = work.groupBy("h1", "h2").agg(F.collect_list(F.struct("anchor", "n", "size", "lo", "end")).alias("wants"))
    some = work.select("h1", "h2").distinct()
    some = F.broadcast(some) if is_small(some, BROADCAST_ROWS) else some
    own = texts.join(some, ["h1", "h2"], "left_semi").groupBy("h1", "h2").agg(F.first("text").alias("text"))
    mine = own.join(wants, ["h1", "h2"])
    parts = mine.withColumn("parts", _cut_udf()(F.col("text"), F.col("wants")))
    rows = parts.select("h1", "h2", F.explode(F.arrays_zip("wants", "parts")).alias("x")).select("x.wants.anchor", "x.wants.n", "h1", "h2", "x.wants.lo", F.col("x.parts").alias("part"), "x.wants.size")
    block = rows.where(F.col("size") <= BLOCK_BYTES).drop("size").repartition("anchor").sortWithinPartitions("anchor")
    spans = settled.unionByName(block.mapInArrow(_sorter(length), "h1 long, h2 long, a int, b int"))
    if work.where(F.col("size") > BLOCK_BYTES).take(1):
        wide = rows.where(F.col("size") > BLOCK_BYTES).select("h1", "h2", "lo", "n", _windows_udf(length)(F.col("part")).alias("ws")).select("h1", "h2", "lo", "n", F.posexplode("ws").alias("i", "w"))
        wide = materialise(wide, "windows")
        many = wide.groupBy("w").agg(F.count("*").alias("m")).where("m > 1").select("w")
        found = wide.where("n = 1").join(many, "w", "left_semi").select("h1", "h2", (F.col("lo") + F.col("i")).cast("int").alias("a"), (F.col("lo") + F.col("i") + length).cast("int").alias("b"))
        spans = spans.unionByName(found)
    return spans


def remove_repeats(docs: DataFrame, length: int = 400, text_col: str = "text") -> DataFrame:
    """``docs`` with ``kept`` (the remaining bytes), ``n_bytes``, ``n_removed`` and ``n_spans`` (maximal removed runs)."""
    spans = repeated_spans(docs, length, text_col).groupBy(F.col("h1").alias("__cc_h1"), F.col("h2").alias("__cc_h2")).agg(F.collect_set(F.struct("a", "b")).alias("__cc_spans"))
    made = ("kept", "n_bytes", "n_removed", "n_spans")
    rest = [c for c in docs.columns if c not in made]
    t = F.coalesce(F.col(text_col), F.lit(""))
    keyed = docs.withColumns({"__cc_h1": F.xxhash64(t), "__cc_h2": F.xxhash64(F.lit(1), t)})
    spans = materialise(spans, "spans")
    touched = spans.select("__cc_h1", "__cc_h2")
    if is_small(touched, BROADCAST_ROWS):  # texts without spans need no shuffle
        keys = F.broadcast(touched)
        hit = keyed.join(keys, ["__cc_h1", "__cc_h2"], "left_semi").join(spans, ["__cc_h1", "__cc_h2"])
        free = keyed.join(keys, ["__cc_h1", "__cc_h2"], "left_anti").withColumn("__cc_spans", F.lit(None).cast(spans.schema["__cc_spans"].dataType))
        keyed = hit.unionByName(free)
    else:
        keyed = keyed.join(spans, ["__cc_h1", "__cc_h2"], "left")
    return keyed.withColumn("__cc_new", _remove_udf()(F.col(text_col), F.col("__cc_spans"))).select(*rest, *(F.col(f"__cc_new.{c}").alias(c) for c in made))
