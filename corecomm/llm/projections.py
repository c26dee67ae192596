"""Near-duplicate vectors by sorted projection passes.

Every pass orders the vectors of a label by the bits of its own random hyperplanes, concatenated to
one key, so near vectors tend to stand close together. Neighbours within a window are compared in
double precision; the links found are joined across passes to components. As any link lies inside one
component, all pairs of a component are then compared block against block, which gives exact numbers of
links whatever the window was. Equal vectors are one class with a count, so copies never meet each other.

Passes run in batches. For evenly spread vectors a first number of passes follows from the number of vectors: enough that
a pair just at the threshold is missed with a chance of at most ``MISS`` when a window must be told apart by the first
bits of the key. Crowded vectors share more bits and meet more rarely, and a window ends where a range of the sort ends, so the
data decide how many more there are: batches go on, without a limit, until one joins no components that were apart before (a share of ``MISS``
of all joins, rounded down). If each batch meets a share r of the pairs, that is when about (1 - r) ** batches are left.

Defined results: rows whose label is null, or whose vector is null, zero, empty, or holds null or
non-finite parts, link with nothing. Vectors of different lengths never link. Rows with equal ids are
nodes with that id; null ids take part in links but never name a component that has another id.
An empty table gives an empty table.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corecomm.llm.batches import text_udf
from corecomm.operators.components import connected_components
from corecomm.plans.scratch import discard, kept, materialise, scope

WINDOW = 96
MISS = 1e-4
KEY_BITS = 48
#: Vectors of one side of a block comparison inside a component.
BLOCK = 1024
CHUNK = 4096


def passes_for(n: int, threshold: float, window: int = WINDOW, miss: float = MISS) -> int:
    """Passes after which a pair at ``threshold`` among ``n`` evenly spread vectors has missed every window with a chance of at most ``miss``."""
    bits = max(1.0, math.log2(max(2, n) / window) + 1)
    meet = (1 - math.acos(min(1.0, threshold)) / math.pi) ** bits
    return max(4, math.ceil(math.log(miss) / math.log1p(-min(meet, 0.999))))


def _class_udf():
    """The vector's class; null for vectors that link with nothing."""

    @text_udf("cid binary, dim int")
    def classes(vectors: pa.Array) -> pa.Array:
        cid, dims = [], []
        for v in vectors.to_pylist():
            ok = bool(v) and None not in v
            m = np.array(v, np.float64) + 0.0 if ok else np.empty(0)
            ok = ok and bool(np.isfinite(m).all()) and bool((m != 0).any())
            cid.append(xxhash.xxh3_128_digest(m.tobytes()) if ok else None)
            dims.append(len(m) if ok else 0)
        return pa.StructArray.from_arrays([pa.array(cid, pa.binary()), pa.array(dims, pa.int32())], ["cid", "dim"])

    return classes


def _keys_udf(first: int, passes: int):
    """The vector's keys in the passes from number ``first`` on."""

    @text_udf("array<long>")
    def keys(vectors: pa.Array) -> pa.Array:
        out: list = [None] * len(vectors)
        by_dim: dict[int, list] = {}
        for i, v in enumerate(vectors.to_pylist()):
            by_dim.setdefault(len(v), []).append((i, v))
        for dim, rows in by_dim.items():
            planes = np.concatenate([np.random.default_rng((dim, first + p)).normal(size=(dim, KEY_BITS)) for p in range(passes)], axis=1)
            for at in range(0, len(rows), CHUNK):
                some = rows[at : at + CHUNK]
                bits = _unit([v for _, v in some]) @ planes > 0
                packed = np.packbits(bits.reshape(len(some), passes, KEY_BITS), axis=2)
                value = np.zeros((len(some), passes), np.int64)
                for b in range(packed.shape[2]):
                    value = (value << 8) | packed[:, :, b]
                for (i, _), v in zip(some, value):
                    out[i] = v
        return pa.array(out, pa.list_(pa.int64()))

    return keys


def _unit(vectors: list) -> np.ndarray:
    m = np.array(vectors, np.float64)
    m = m / np.abs(m).max(1, keepdims=True)
    return m / np.sqrt((m * m).sum(1, keepdims=True))


def _window_pass(threshold: float, window: int):
    """Compares sorted rows (pass, label, dim, key, cid, vector) with their next neighbours; gives a spanning forest of the links."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tail: tuple[list, list, np.ndarray] | None = None
        for batch in batches:
            n = batch.num_rows
            for at in range(0, n, CHUNK):
                part = batch.slice(at, CHUNK)
                group = list(zip(*(part.column(k).to_pylist() for k in ("pass", "label", "dim"))))
                cids = part.column("cid").to_pylist()
                vecs = part.column("vector").to_pylist()
                units = list(_unit(vecs)) if len({len(v) for v in vecs}) == 1 else [_unit([v])[0] for v in vecs]
                if tail:
                    group, cids, units = tail[0] + group, tail[1] + cids, tail[2] + units
                yield _link(group, cids, units, threshold, window, len(tail[1]) if tail else 0)
                tail = (group[-window:], cids[-window:], units[-window:])

    return run


def _link(group: list, cids: list, units: list, threshold: float, window: int, seen: int) -> pa.RecordBatch:
    parent = list(range(len(cids)))

    def root(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    out_a, out_b = [], []
    lo = 0
    while lo < len(cids):
        hi = lo
        while hi < len(cids) and group[hi] == group[lo]:
            hi += 1
        m = np.stack(units[lo:hi])
        for k in range(1, min(window, hi - lo - 1) + 1):
            near = np.flatnonzero(np.einsum("ij,ij->i", m[:-k], m[k:]) >= threshold)
            for i in (near + lo).tolist():
                if i + k >= seen:
                    a, b = root(i), root(i + k)
                    if a != b:
                        parent[b] = a
                        out_a.append(cids[i])
                        out_b.append(cids[i + k])
        lo = hi
    return pa.RecordBatch.from_arrays([pa.array(out_a, pa.binary()), pa.array(out_b, pa.binary())], ["a", "b"])


def _block_counts(threshold: float):
    """Links of each class in one pair of blocks of one component, weighted by the other class's count."""

    def count(table: pa.Table) -> pa.Table:
        part = table.column("part").to_numpy()
        cid, n = table.column("cid").to_pylist(), table.column("n").to_numpy()
        m = _unit(table.column("vector").to_pylist())
        a, b = np.flatnonzero(part == 0), np.flatnonzero(part == 1)
        links = np.zeros(len(cid), np.int64)
        if len(b):
            near = m[a] @ m[b].T >= threshold
            links[a], links[b] = near @ n[b], n[a] @ near
        else:
            near = m @ m.T >= threshold
            np.fill_diagonal(near, False)
            links = near @ n
        return pa.table({"cid": pa.array(cid, pa.binary()), "links": pa.array(links, pa.int64())})

    return count


def _member(named: DataFrame, threshold: float, window: int, passes: int | None) -> DataFrame:
    """(node, component) of the classes that the passes link: exactly ``passes`` of them, or as many as the data ask for."""
    order = ["pass", "label", "dim", "key", "cid"]
    enough = passes or passes_for(named.count(), threshold, window)
    each = passes or math.ceil(enough / 2)
    done, joins, member = 0, 0, None
    while True:
        with scope():
            laid = named.withColumn("keys", _keys_udf(done, each)(F.col("vector"))).select(F.posexplode("keys").alias("pass", "key"), "label", "dim", "cid", "vector")
            sorted_rows = laid.repartitionByRange(*order).sortWithinPartitions(*order)
            links = sorted_rows.select("pass", "label", "dim", "cid", "vector").mapInArrow(_window_pass(threshold, window), "a binary, b binary")
            if member is not None:
                links = links.unionByName(member.where("node <> component").select(F.col("component").alias("a"), F.col("node").alias("b")))
            after = kept(materialise(connected_components(links), "member"))
        if member is not None:
            discard(member)
        member, done = after, done + each
        now = member.where("node <> component").count()
        if passes or (done >= enough and now - joins <= MISS * now):
            return member
        joins = now


def vector_duplicates(vectors: DataFrame, threshold: float = 0.98, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str | None = "label", window: int = WINDOW, passes: int | None = None) -> DataFrame:
    """(id_col, n_links, component_id, kept): one row a row of ``vectors``; links join vectors of one label with a cosine of ``threshold`` or more."""
    label = F.col(label_col) if label_col else F.lit(0)
    base = vectors.select(F.col(id_col).alias("id"), label.alias("label"), F.col(vector_col).alias("vector"))
    keyed = base.withColumn("vector", F.when(F.col("label").isNotNull(), F.col("vector"))).withColumn("k", _class_udf()(F.col("vector")))
    rows = materialise(keyed.select("id", "label", "k.cid", "k.dim", F.when(F.col("k.cid").isNotNull(), F.col("vector")).alias("vector")), "vectors")
    classes = rows.where("cid is not null").groupBy("label", "cid").agg(F.count("*").alias("n"), F.min("id").alias("id"), F.first("dim").alias("dim"), F.first("vector").alias("vector"))
    # one class a label: the label is part of the class's name
    named = materialise(classes.withColumn("cid", F.concat(F.col("cid"), F.md5(F.col("label").cast("string").cast("binary")).cast("binary"))), "classes")
    member = _member(named, threshold, window, passes)
    sizes = member.groupBy("component").agg(F.count("*").alias("size"))
    blocks = F.ceil(F.col("size") / BLOCK).cast("int")
    placed = (
        named.select("cid", "n", "vector").join(member, F.col("cid") == F.col("node")).join(sizes, "component")
        .withColumn("blocks", blocks).withColumn("own", F.pmod(F.xxhash64("cid"), F.col("blocks")).cast("int"))
    )
    paired = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select(
        "component", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"), (F.col("own") > F.col("other")).cast("int").alias("part"), "cid", "n", "vector"
    )
    counted = paired.groupBy("component", "x", "y").applyInArrow(_block_counts(threshold), "cid binary, links long").groupBy("cid").agg(F.sum("links").alias("links"))
    least = named.select("cid", "id").join(member, F.col("cid") == F.col("node"), "left").select("id", "cid", F.coalesce("component", "cid").alias("comp"))
    first = least.groupBy("comp").agg(F.min("id").alias("component_id"))
    of_class = least.join(first, "comp").select("cid", "component_id").join(named.select("cid", "n"), "cid").join(counted, "cid", "left").select(
        "cid", "component_id", (F.col("n") - 1 + F.coalesce("links", F.lit(0))).alias("n_links")
    )
    own = F.concat(F.col("cid"), F.md5(F.col("label").cast("string").cast("binary")).cast("binary"))
    done = rows.select("id", own.alias("cid")).join(of_class, "cid", "left")
    component = F.when(F.col("cid").isNull(), F.col("id")).otherwise(F.col("component_id"))
    return done.select(F.col("id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.col("id").eqNullSafe(component).alias("kept"))
