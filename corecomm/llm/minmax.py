"""Near-duplicate documents by min-max hashing over word shingles.

A document is the set of its distinct word shingles. Under each of the hash functions both the
smallest and the largest value are kept: either agrees between two sets with a probability equal to
their Jaccard similarity, so half the hash evaluations give as many signature values, and the two are
negatively correlated, which lowers the variance of what they estimate. Bands of ``BAND_ROWS``
values, each with minima and maxima, become bucket keys; the number of bands follows from the
threshold and ``MISS``, the accepted chance that a pair just at the threshold shares no bucket.

Documents with equal word sequences form one class first, so copies never meet each other. In
every bucket each class is compared, on full shingle sets, with the one that sits in the largest buckets
altogether, most likely the text that the others were copied from. Buckets whose classes then still lie
in more than one component are finished exactly: small ones pair all classes across components; in
larger ones pairs must also share enough of their differences from a common hub, the best connected class
that any of them shares a bucket with (a prefix filter on differences, which loses no pair over the threshold). Links that pass are joined to components.

Defined results: words are split at ASCII white space and A-Z is lower-cased. Fewer words than a
shingle give one shingle of all words. A text without words (or null) has an empty set, links with nothing
and is its own component. Rows that share an id are nodes with that id. Null ids take part
in links but never name a component that has another id. An empty table gives an empty table.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from corecomm.llm.batches import small_batches, text_udf, tidy
from corecomm.operators.components import connected_components
from corecomm.plans.scratch import is_small, kept, materialise, scope

BAND_ROWS = 4
MISS = 1e-6
#: Unresolved buckets of at most so many classes pair them directly; larger ones go through the prefix filter.
PAIR_BUCKET = 8
#: Levels of distance from the hub that lookups are sized by; the last holds all that is farther.
LEVELS = 48
#: Levels that lookups are joined by at a time.
BAND = 6
#: Most ids that a broadcast may hold (under 100 MB).
BROADCAST_IDS = 1_000_000
_U = np.uint64


def bands_for(threshold: float, rows: int = BAND_ROWS, miss: float = MISS) -> int:
    """Bands of ``rows`` values that miss a pair at ``threshold`` with a chance of at most ``miss``."""
    return max(1, math.ceil(math.log(miss) / math.log1p(-(threshold**rows))))


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


class Shingler:
    """Distinct shingle hashes of texts; keeps a bounded table of word hashes."""

    def __init__(self, size: int, table_words: int = 300_000):
        self.size, self.table_words, self.table = size, table_words, {}

    def word_hashes(self, words: list[bytes]) -> np.ndarray:
        table = self.table
        try:
            return np.fromiter(map(table.__getitem__, words), np.uint64, len(words))
        except KeyError:
            pass
        if len(table) > self.table_words:
            table.clear()
        h = xxhash.xxh3_64_intdigest
        for w in words:
            if w not in table:
                table[w] = h(w)
        return np.fromiter(map(table.__getitem__, words), np.uint64, len(words))

    def shingles(self, words: list[bytes]) -> np.ndarray:
        if not words:
            return np.empty(0, np.uint64)
        h = self.word_hashes(words)
        k = min(self.size, len(h))
        n = len(h) - k + 1
        out = np.full(n, k, np.uint64)
        for i in range(k):
            out = _mix(out + h[i : i + n] * _U(0x9E3779B97F4A7C15))
        return np.unique(out)


def signature(shingles: np.ndarray, hashes: int) -> np.ndarray:
    """The smallest and the largest value of each hash function: minima first, then maxima."""
    seeds = _mix(np.arange(1, hashes + 1, dtype=np.uint64) * _U(0xD1B54A32D192ED03))
    low, high = np.full(hashes, ~_U(0)), np.zeros(hashes, np.uint64)
    for at in range(0, len(shingles), 4096):
        x = (shingles[at : at + 4096, None] ^ seeds[None, :]) * _U(0xBF58476D1CE4E5B9)
        x ^= x >> _U(32)
        x *= _U(0x94D049BB133111EB)
        low, high = np.minimum(low, x.min(0)), np.maximum(high, x.max(0))
    return np.concatenate((low, high))


def band_keys(sig: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """One 64-bit key a band; a band takes minima and maxima in turn."""
    half = len(sig) // 2
    mixed = np.stack((sig[:half], sig[half:]), 1).ravel()[: bands * rows].reshape(bands, rows)
    key = np.arange(1, bands + 1, dtype=np.uint64)
    for i in range(rows):
        key = _mix(key + mixed[:, i] * _U(0x9E3779B97F4A7C15))
    return key


def _signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def _signature_udf(size: int, bands: int, rows: int):
    hashes = math.ceil(bands * rows / 2)

    @text_udf("cid binary, n long, bands array<long>")
    def sign(texts: pa.Array) -> pa.Array:
        s = Shingler(size)
        cid, n, keys = [], [], []
        for t in texts:
            words = words_of(t.as_py())
            sh = s.shingles(words)
            n.append(len(sh))
            cid.append(xxhash.xxh3_128_digest(b" ".join(words)) if words else None)
            keys.append(_signed(band_keys(signature(sh, hashes), bands, rows)) if len(sh) else np.empty(0, np.int64))
        del s
        tidy()
        return pa.StructArray.from_arrays([pa.array(cid, pa.binary()), pa.array(n, pa.int64()), pa.array(keys, pa.list_(pa.int64()))], ["cid", "n", "bands"])

    return sign


def _sets_udf(size: int):
    @text_udf("cid binary, shingles array<long>")
    def sets(texts: pa.Array) -> pa.Array:
        s = Shingler(size)
        cid, out = [], []
        for t in texts:
            words = words_of(t.as_py())
            cid.append(xxhash.xxh3_128_digest(b" ".join(words)) if words else None)
            out.append(_signed(s.shingles(words)))
        del s
        tidy()
        return pa.StructArray.from_arrays([pa.array(cid, pa.binary()), pa.array(out, pa.list_(pa.int64()))], ["cid", "shingles"])

    return sets


def _sets_of(docs: DataFrame, reps: DataFrame, id_col: str, text_col: str, size: int) -> DataFrame:
    """(cid, shingles) of the classes in ``reps`` (cid, id), made anew from the texts of those ids."""
    few = is_small(reps, BROADCAST_IDS)
    hint = F.broadcast if few else (lambda x: x)
    ids = reps.select(F.col("id").alias("__rid")).distinct()
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(hint(ids), F.col("id").eqNullSafe(F.col("__rid")), "left_semi")
    made = texts.select(_sets_udf(size)(F.col("text")).alias("s")).select("s.cid", "s.shingles")
    return made.join(hint(reps.select("cid")), "cid", "left_semi").groupBy("cid").agg(F.first("shingles").alias("shingles"))


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) whose full sets reach ``percent`` of Jaccard similarity."""
    left = sets.select(F.col("cid").alias("a"), F.col("shingles").alias("sa"))
    right = sets.select(F.col("cid").alias("b"), F.col("shingles").alias("sb"))
    common = F.size(F.array_intersect("sa", "sb"))
    return (
        pairs.join(left, "a").join(right, "b").select("a", "b", common.alias("c"), (F.size("sa") + F.size("sb")).alias("t")).where(100 * F.col("c") >= percent * (F.col("t") - F.col("c"))).select("a", "b")
    )


def near_duplicates(docs: DataFrame, percent: int = 80, shingle: int = 5, id_col: str = "doc_id", text_col: str = "text", band_rows: int = BAND_ROWS, miss: float = MISS) -> DataFrame:
    """(id_col, n_shingles, component_id, kept, class_id): one row a row of ``docs``.

    Documents link if 100 * |intersection| >= ``percent`` * |union| of their shingle sets.
    """
    done = _components(docs, percent, shingle, id_col, text_col, band_rows, miss)
    component = F.when(F.col("cid").isNull(), F.col("id")).otherwise(F.col("component_id"))
    return done.select(
        F.col("id").alias(id_col), F.col("n").alias("n_shingles"), component.alias("component_id"), F.col("id").eqNullSafe(component).alias("kept"), F.col("cid").alias("class_id")
    )


def _components(docs: DataFrame, percent: int, shingle: int, id_col: str, text_col: str, band_rows: int = BAND_ROWS, miss: float = MISS, carry: tuple[str, ...] = ()) -> DataFrame:
    """(id, cid, n, *carry, comp, component_id): every row's class, the class that names its component, and the component's smallest id; null without words.

    Of the tables written on the way only the rows' classes and the classes' components outlive the call.
    """
    small_batches(docs.sparkSession)
    bands = bands_for(percent / 100, band_rows, miss)
    sign = _signature_udf(shingle, bands, band_rows)
    with scope():
        signed = materialise(docs.select(F.col(id_col).alias("id"), *carry, sign(F.col(text_col)).alias("s")).select("id", *carry, "s.cid", "s.n", "s.bands"), "signatures")
        classes = materialise(signed.where("cid is not null").groupBy("cid").agg(F.min("id").alias("id"), F.first("n").alias("n"), F.first("bands").alias("bands")), "classes")
        buckets = classes.select("cid", "id", "n", F.posexplode("bands").alias("band", "key"))
        sizes = buckets.groupBy("band", "key").agg(F.count("*").alias("m")).where("m > 1")
        shared = materialise(buckets.join(sizes, ["band", "key"]), "shared")
        ranked = shared.join(shared.groupBy("cid").agg(F.sum("m").alias("fame")), "cid")
        hubs = ranked.groupBy("band", "key").agg(F.max(F.struct("fame", "cid", "n")).alias("h")).select("band", "key", F.col("h.cid").alias("hub"), F.col("h.n").alias("hub_n"), F.struct("h.fame", F.col("h.cid").alias("cid")).alias("known"))
        met = materialise(shared.join(hubs, ["band", "key"]), "met")
        fits = 100 * F.least("n", "hub_n") >= percent * F.greatest("n", "hub_n")
        pairs = materialise(met.where((F.col("cid") != F.col("hub")) & fits).select(F.col("hub").alias("a"), F.col("cid").alias("b")).distinct(), "pairs")
        named = classes.select("cid", "id")
        need = pairs.select(F.col("a").alias("cid")).unionByName(pairs.select(F.col("b").alias("cid"))).distinct()
        sets = materialise(_sets_of(docs, materialise(named.join(need, "cid"), "need"), id_col, text_col, shingle), "sets")
        links = materialise(_confirmed(pairs, sets, percent), "links")
        member = materialise(connected_components(links), "member")

        # buckets with classes of more than one component
        ref = met.groupBy("cid").agg(F.max("known").alias("known"))  # the best connected class that shares a bucket with it
        crowded = met.drop("known").join(ref, "cid").join(member, F.col("cid") == F.col("node"), "left").select("band", "key", "cid", "id", "n", "m", "known", F.coalesce("component", "cid").alias("comp"))
        split = crowded.groupBy("band", "key").agg(F.min("comp").alias("c0"), F.max("comp").alias("c1"), F.max("known").alias("known")).where("c0 <> c1").select("band", "key", F.col("known.cid").alias("hub"))
        split = materialise(split, "split")
        if split.take(1):
            left = materialise(crowded.drop("known").join(split, ["band", "key"]), "crowded")
            x = left.where(F.col("m") <= PAIR_BUCKET).select("band", "key", F.col("cid").alias("a"), F.col("n").alias("na"), F.col("comp").alias("ca"))
            y = left.where(F.col("m") <= PAIR_BUCKET).select("band", "key", F.col("cid").alias("b"), F.col("n").alias("nb"), F.col("comp").alias("cb"))
            close = (F.col("a") < F.col("b")) & (F.col("ca") != F.col("cb")) & (100 * F.least("na", "nb") >= percent * F.greatest("na", "nb"))
            more = x.join(y, ["band", "key"]).where(close).select("a", "b")
            large = materialise(left.where(F.col("m") > PAIR_BUCKET).select("hub", "cid", "n", "comp").distinct(), "large")
            refs = large.select(F.col("hub").alias("cid")).distinct().join(named, "cid")
            need = left.select("cid", "id").unionByName(refs.select("cid", "id")).distinct()
            sets = materialise(_sets_of(docs, materialise(need, "need"), id_col, text_col, shingle), "sets")
            home = refs.join(member, F.col("cid") == F.col("node"), "left").select(F.col("cid").alias("hub"), F.coalesce("component", "cid").alias("home"))
            out = large.join(home, "hub")
            to_hub = out.where("comp <> home").select(F.least("hub", "cid").alias("a"), F.greatest("hub", "cid").alias("b"))
            tested = pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
            more = more.unionByName(to_hub).unionByName(_by_difference(out, sets, percent)).distinct().join(tested, ["a", "b"], "left_anti")
            links = materialise(links.unionByName(_confirmed(more, sets, percent)), "links")
            member = materialise(connected_components(links), "member")

        first = classes.select("cid", "id").join(member, F.col("cid") == F.col("node"), "left").select("cid", "id", F.coalesce("component", "cid").alias("comp"))
        least = first.groupBy("comp").agg(F.min("id").alias("component_id"))
        of_class = kept(materialise(first.join(least, "comp").select("cid", "comp", "component_id"), "components"))
        return kept(signed).select("id", "cid", "n", *carry).join(of_class, "cid", "left")


def _by_difference(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b): candidates among the members (hub, cid, n, comp, home) of each hub's buckets that lie in different components; home is the hub's.

    Written against their hub h, sets are what they add to it (A) and lack of it (M), and the intersection of x and y is
    |h| - |Mx| - |My| + |Ax & Ay| + |Mx & My|. With c = t / (1 + t) and f(x) = c |x| + |Mx| - |h| / 2, a link needs f(x) + f(y)
    shared differences at least. One of the two lies outside the hub's component, so it misses the threshold with the hub and
    the sum is above 0. It is enough to look up so many differences of each that fewer than that are left over, in one
    order for all: what fewest members share comes first. Members are dealt into levels of f, and how many are
    looked up depends on the own f and the partner's level: far members need many shared differences, so few lookups.
    """
    own = sets.select("cid", F.col("shingles").alias("own"))
    base = sets.select(F.col("cid").alias("hub"), F.col("shingles").alias("base"))
    c = percent / (100 + percent)
    half = F.size("base") / 2
    step = F.greatest(F.lit(1.0), F.size("base") * 0.01)
    f = c * F.col("n") + F.size("minus") - half
    level = F.least(F.floor((f + (1 - 2 * c) * half) / step), F.lit(LEVELS - 1)).cast("int")
    apart = (
        members.join(own, "cid").join(base, "hub")
        .withColumns({"plus": F.array_sort(F.array_except("own", "base")), "minus": F.array_sort(F.array_except("base", "own"))})
        .select("hub", "cid", "n", "comp", (F.col("comp") != F.col("home")).alias("out"), "plus", "minus", f.alias("f"), level.alias("level"), step.alias("step"), (-(1 - 2 * c) * half).alias("floor"))
    )
    apart = materialise(apart, "apart")
    kind = lambda name, added: F.transform(name, lambda v: F.struct(F.lit(added).alias("added"), v.alias("v")))
    diffs = materialise(apart.select("hub", "cid", F.explode(F.concat(kind("plus", True), kind("minus", False))).alias("d")).select("hub", "cid", "d.*"), "diffs")
    # a difference that a single member holds stands first in its order and meets none, so it needs no row
    shared = diffs.groupBy("hub", "added", "v").agg(F.count("*").alias("df")).where("df > 1")
    own_order = Window.partitionBy("hub", "cid").orderBy("df", "added", "v")
    ranked = diffs.join(shared, ["hub", "added", "v"]).withColumns({"nth": F.row_number().over(own_order), "held": F.count("*").over(Window.partitionBy("hub", "cid"))})
    # looked up for the partners' levels that need at most those from it on: one row holds the highest such level
    reach = F.floor((F.col("held") - F.col("nth") + 1 - F.col("f") - F.col("floor")) / F.col("step") + 1e-6)
    few = apart.select("hub", "cid", "n", "comp", "out", "f", "floor", "step", "level")
    places = materialise(ranked.join(few, ["hub", "cid"]).withColumn("reach", reach).where("reach >= 0").select("hub", "added", "v", "cid", "n", "comp", "out", "level", "reach"), "places")
    # equal keys also agree on the bands of both levels, which leaves few pairs whose levels are not within each other's reach
    band, upto = F.floor(F.col("level") / BAND), F.sequence(F.lit(0).cast("long"), F.floor(F.least("reach", F.lit(LEVELS - 1)) / BAND))
    asked = places.where("out").select("hub", "added", "v", band.alias("bx"), F.explode(upto).alias("by"), F.col("cid").alias("x"), F.col("n").alias("nx"), F.col("comp").alias("cx"), F.col("level").alias("lx"), F.col("reach").alias("rx"))
    listed = places.select("hub", "added", "v", F.explode(upto).alias("bx"), band.alias("by"), F.col("cid").alias("y"), F.col("n").alias("ny"), F.col("comp").alias("cy"), F.col("level").alias("ly"), F.col("reach").alias("ry"))
    close = (F.col("cx") != F.col("cy")) & (F.col("lx") <= F.col("ry")) & (F.col("ly") <= F.col("rx")) & (100 * F.least("nx", "ny") >= percent * F.greatest("nx", "ny"))
    return asked.join(listed, ["hub", "added", "v", "bx", "by"]).where(close).select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()


def keep_one(docs: DataFrame, percent: int = 80, shingle: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one row of each near-duplicate group, that of the smallest id (null after all others), and every row without words.

    Rows are named by id and text, so rows that share an id, or have none, stand for themselves.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    named = docs.withColumns({"__cc_h1": F.xxhash64(text), "__cc_h2": F.xxhash64(F.lit(1), text)})
    key = ["id", "__cc_h1", "__cc_h2"]
    with scope():
        found = _components(named, percent, shingle, id_col, text_col, carry=tuple(key[1:])).where("cid is not null").groupBy("comp", *key).agg(F.count("*").alias("rows"))
        found = kept(materialise(found, "groups"))
    least = F.min(F.struct(F.col("id").isNull().alias("bare"), *key, "rows")).alias("x")
    chosen = materialise(found.groupBy("comp").agg(least).select("x.id", "x.__cc_h1", "x.__cc_h2", "x.rows"), "chosen")

    def same(a: DataFrame, b: DataFrame, id_of: str) -> Column:
        return a[id_of].eqNullSafe(b["__cc_id"]) & (a["__cc_h1"] == b["__cc_k1"]) & (a["__cc_h2"] == b["__cc_k2"])

    def keys_of(df: DataFrame) -> DataFrame:
        return df.select(F.col("id").alias("__cc_id"), F.col("__cc_h1").alias("__cc_k1"), F.col("__cc_h2").alias("__cc_k2"))

    first = keys_of(chosen)
    gone = keys_of(found.join(first, same(found, first, "id"), "left_anti"))
    stay = named.join(gone, same(named, gone, id_col), "left_anti")
    again = keys_of(chosen.where("rows > 1"))
    if not again.take(1):
        return stay.select(*docs.columns)
    once = stay.join(again, same(stay, again, id_col), "left_semi").dropDuplicates([id_col, "__cc_h1", "__cc_h2"])
    return stay.join(again, same(stay, again, id_col), "left_anti").unionByName(once).select(*docs.columns)
