"""Toxicity scores from subword bags: averaged n-gram embeddings under a linear softmax.

A word is the set of its character n-grams, white space and punctuation acting as its borders. A
word's vector is the mean of its n-gram embeddings, a text's vector the mean over its words, and a
two-class softmax reads it. Embeddings and softmax are trained jointly in numpy by Adam on a bounded
sample of labelled rows, so misspellings and word forms never seen share the vectors of their
n-grams. After training each n-gram's part in the score is one number, so workers hold one table
of ``2**bits`` floats, whatever the size of the corpus; whole texts are scored batch by batch.

Defined results: null and empty texts have no words and get the score of the bias, which the share
of label 1 sets. Rows without a label, with a null id or a null text train nothing. Without labels of
both classes every score is the share of label 1 (0 without labels). Repeated rows score alike.
Output columns replace input columns of the same name.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corecomm.llm.batches import small_batches, text_udf, tidy
from corecomm.plans.scratch import materialise, scope

SIZES = (3, 4, 5)
#: Bound of the training sample: rows with label 0 and with label 1.
TRAIN_ROWS = (4000, 1500)
BITS = 18
PIECE_CHARS = 1 << 19
LEAST_DOCS, LEAST_Z = 4, 3.0


def held_out(doc_id: Column) -> Column:
    """The fixed test fold: crc32 of the id as text, modulo 5, is 0."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def _word_chars() -> np.ndarray:
    table = np.fromiter((chr(i).isalnum() for i in range(0x10000)), bool, 0x10000)
    return table


_WORD: np.ndarray | None = None


def grams(texts: list[str], bits: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For every n-gram of every word: its bucket, its weight (1 over the word's n-grams and the text's words), its text."""
    global _WORD
    if _WORD is None:
        _WORD = _word_chars()
    marks = "\x01".join(["", *(t.lower().replace("\x01", " ") for t in texts), ""])  # the mark itself is no part of a word
    code = np.frombuffer(marks.encode("utf-32-le", "surrogatepass"), np.uint32)
    border = code == 1
    word = np.where(code < 0x10000, _WORD[np.minimum(code, 0xFFFF)], True) & ~border
    doc = np.cumsum(border, dtype=np.int32) - 1
    keep = word.copy()
    keep[0] = True
    keep[1:] |= ~word[1:] & word[:-1]
    code, word, doc = np.where(word, code, 1)[keep].astype(np.uint64), word[keep], doc[keep]
    first = word & ~np.concatenate(([False], word[:-1]))
    which = np.cumsum(first, dtype=np.int32) - 1
    n_words = int(first.sum())
    if not n_words:
        return np.empty(0, np.uint32), np.empty(0, np.float32), np.empty(0, np.int32)
    buckets, owners = [], []
    rolled, inner = code.copy(), np.ones(len(code), bool)
    mult = np.uint64(0x9E3779B97F4A7C15)
    for n in range(2, max(SIZES) + 1):
        rolled = rolled[:-1] * mult + code[n - 1 :]
        inner = inner[:-1] & (word[n - 2 : len(word) - 1] if n > 2 else True)
        if n in SIZES:
            at = np.flatnonzero(inner)
            h = rolled[at] ^ (rolled[at] >> np.uint64(29))
            h = (h + np.uint64(n)) * np.uint64(0xBF58476D1CE4E5B9)
            buckets.append((h >> np.uint64(64 - bits)).astype(np.uint32))
            owners.append(which[at + 1])
    bucket, owner = np.concatenate(buckets), np.concatenate(owners)
    doc_of = doc[first]
    per_word = np.bincount(owner, minlength=n_words)
    per_doc = np.bincount(doc_of, minlength=len(texts))
    weight = (1.0 / np.maximum(per_word, 1) / per_doc[doc_of]).astype(np.float32)
    return bucket, weight[owner], doc_of[owner]


@dataclass
class ToxicityModel:
    """``part``: each bucket's share of the log odds; ``bias``: the log odds of a text without words."""

    part: np.ndarray
    bias: float
    bits: int = BITS

    def score(self, texts: list[str]) -> np.ndarray:
        out = np.full(len(texts), self.bias)
        for lo, hi in _pieces(texts):
            bucket, weight, doc = grams(texts[lo:hi], self.bits)
            out[lo:hi] += np.bincount(doc, weights=self.part[bucket] * weight, minlength=hi - lo)
        return 1 / (1 + np.exp(-np.clip(out, -60, 60)))


def _pieces(texts: list[str]) -> Iterator[tuple[int, int]]:
    lo, size = 0, 0
    for i, t in enumerate(texts):
        if size and size + len(t) > PIECE_CHARS:
            yield lo, i
            lo, size = i, 0
        size += len(t) + 1
    if lo < len(texts):
        yield lo, len(texts)


def bag_of(text: str, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """A text as training sees it: its distinct buckets, at most ``2**bits`` of them whatever its length, and their summed weights."""
    seen, sums = np.empty(0, np.int64), np.empty(0, np.float64)
    bucket, weight, _ = grams([text], bits)
    if len(bucket):
        seen, inverse = np.unique(bucket, return_inverse=True)
        sums = np.bincount(inverse, weights=weight, minlength=len(seen))
    return seen.astype(np.int32), sums.astype(np.float32)


def telling(df0, df1, n0: int, n1: int, least_docs: int = LEAST_DOCS, least_z: float = LEAST_Z):
    """Whether a bucket gets an embedding: enough texts hold it and its frequencies in the classes lie ``least_z`` standard errors apart; columns or arrays."""
    pooled = (df0 + df1) / (n0 + n1)
    gap = df1 / n1 - df0 / n0
    return (df0 + df1 >= least_docs) & (gap * gap >= least_z**2 * (pooled * (1 - pooled) + 1e-12) * (1 / n0 + 1 / n1))


def train_bags(bags: list[tuple[np.ndarray, np.ndarray]], toxic: list[int], prior: float, used: np.ndarray, bits: int = BITS, dim: int = 4, epochs: int = 80, rate: float = 0.15, decay: float = 2e-3, gain: float = 60.0, seed: int = 0) -> ToxicityModel:
    """Fit embeddings of the ``used`` buckets (sorted) and the softmax jointly by Adam over all bags; ``prior`` is the share of label 1 in use.

    Buckets that are not used count as zero vectors.
    """
    y = np.asarray(toxic, np.int64)
    size = 1 << bits
    if not len(y) or y.min() == y.max():
        return prior_only(prior, bits)
    place = np.full(size, -1, np.int32)
    place[used] = np.arange(len(used), dtype=np.int32)
    picked = [place[c] >= 0 for c, _ in bags]
    ends = np.array([p.sum() for p in picked])
    col = np.concatenate([place[c[p]] for (c, _), p in zip(bags, picked)])
    val = np.concatenate([v[p] for (_, v), p in zip(bags, picked)]) * np.float32(gain)
    row = np.repeat(np.arange(len(bags), dtype=np.int32), ends)
    del picked
    order = np.argsort(col, kind="stable")
    row_c, val_c = row[order], val[order]
    found, start_c = np.unique(col[order], return_index=True)
    del order
    rng = np.random.default_rng(seed)
    emb = rng.normal(0, 0.1, (len(used), dim)).astype(np.float32)
    soft, bias = rng.normal(0, 0.5, (dim, 2)).astype(np.float32), np.zeros(2, np.float32)
    state = [[np.zeros_like(p), np.zeros_like(p)] for p in (emb, soft, bias)]
    target = np.eye(2, dtype=np.float32)[y]
    for step in range(1, epochs + 1):
        doc = np.stack([np.bincount(row, weights=emb[col, k] * val, minlength=len(y)) for k in range(dim)], 1).astype(np.float32)
        logit = doc @ soft + bias
        p = np.exp(logit - logit.max(1, keepdims=True))
        p /= p.sum(1, keepdims=True)
        miss = (p - target) / len(y)
        back = miss @ soft.T
        d_emb = decay * emb / max(1, len(used)) * 100
        if len(found):
            d_emb[found] += np.stack([np.add.reduceat(back[row_c, k] * val_c, start_c) for k in range(dim)], 1)
        for param, grad, s in zip((emb, soft, bias), (d_emb, doc.T @ miss + decay * soft, miss.sum(0)), state):
            s[0] += 0.1 * (grad - s[0])
            s[1] += 0.01 * (grad * grad - s[1])
            param -= rate * (s[0] / (1 - 0.9**step)) / (np.sqrt(s[1] / (1 - 0.99**step)) + 1e-8)
    share, own = min(max(prior, 1e-9), 1 - 1e-9), y.mean()
    shift = np.log(share / (1 - share)) - np.log(own / (1 - own))
    part = np.zeros(size, np.float32)
    part[used] = emb @ (soft[:, 1] - soft[:, 0]) * gain
    return ToxicityModel(part, float(bias[1] - bias[0] + shift), bits)


def prior_only(prior: float, bits: int = BITS) -> ToxicityModel:
    share = min(max(prior, 1e-9), 1 - 1e-9)
    return ToxicityModel(np.zeros(1 << bits, np.float32), float(np.log(share / (1 - share))), bits)


def train(texts: list[str], toxic: list[int], prior: float, bits: int = BITS, **how) -> ToxicityModel:
    """The same from texts in memory."""
    if len(set(toxic)) < 2:
        return prior_only(prior, bits)
    bags = [bag_of(t, bits) for t in texts]
    df = [np.bincount(np.concatenate([c for (c, _), y in zip(bags, toxic) if y == k]), minlength=1 << bits) for k in (0, 1)]
    used = np.flatnonzero(telling(df[0], df[1], toxic.count(0), toxic.count(1)))
    return train_bags(bags, toxic, prior, used if len(used) else np.flatnonzero(df[0] + df[1]), bits, **how)


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", train_rows: tuple[int, int] = TRAIN_ROWS, bits: int = BITS, **how) -> ToxicityModel:
    """Train on at most ``train_rows`` labelled ids of the two classes, the ones with the smallest hashes, outside the test fold.

    Texts become bags where they lie; one task then trains on the bags, so neither texts nor training arrays reach the
    driver. Of rows that share an id one text is taken, the smallest, and a label of 1 wins.
    """
    spark = docs.sparkSession
    known = labels.where(F.col(label_col).isin(0, 1) & F.col(id_col).isNotNull() & ~held_out(F.col(id_col))).select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("y"))
    known = known.groupBy("id").agg(F.max("y").alias("y"))
    total, ones = known.agg(F.count("*"), F.sum("y")).first()
    prior = (ones or 0) / total if total else 0.0
    if not total:
        return prior_only(prior, bits)
    small_batches(spark)
    some = [known.where(F.col("y") == y).orderBy(F.xxhash64("id"), "id").limit(train_rows[y]) for y in (0, 1)]

    @text_udf("buckets array<int>, weights array<float>")
    def bag(texts: pa.Array) -> pa.Array:
        made = [bag_of(t.as_py() or "", bits) for t in texts]
        out = pa.StructArray.from_arrays([pa.array([b for b, _ in made], pa.list_(pa.int32())), pa.array([w for _, w in made], pa.list_(pa.float32()))], ["buckets", "weights"])
        del made
        tidy()
        return out

    with scope():
        picked = F.broadcast(materialise(some[0].unionByName(some[1]), "picked"))  # at most the sum of train_rows
        texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).where(F.col("text").isNotNull()).join(picked, "id").groupBy("id", "y").agg(F.min("text").alias("text"))
        bags = materialise(texts.select("id", "y", bag(F.col("text")).alias("b")).select("id", "y", "b.buckets", "b.weights"), "bags")
        n0, n1 = bags.agg(F.coalesce(F.sum(1 - F.col("y")), F.lit(0)), F.coalesce(F.sum("y"), F.lit(0))).first()
        if not n0 or not n1:
            return prior_only(prior, bits)
        df = materialise(bags.select("y", F.explode("buckets").alias("bucket")).groupBy("bucket").agg(F.sum(1 - F.col("y")).alias("df0"), F.sum("y").alias("df1")), "df")
        used = df.where(telling(F.col("df0"), F.col("df1"), n0, n1)).select("bucket")
        used = np.array([r[0] for r in (used if used.take(1) else df.select("bucket")).collect()], np.int64)  # 2**bits at most
        used.sort()

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = []
            for batch in batches:
                for i, y, b, w in zip(*(batch.column(c) for c in ("id", "y", "buckets", "weights"))):
                    at, v = b.values.to_numpy(), w.values.to_numpy()
                    mine = np.isin(at, used, assume_unique=True)
                    held.append((str(i.as_py()), y.as_py(), at[mine], v[mine]))
            held.sort(key=lambda r: r[0])
            model = train_bags([(b, v) for _, _, b, v in held], [y for _, y, _, _ in held], prior, used, bits, **how)
            del held
            tidy()
            yield pa.RecordBatch.from_arrays([pa.array([model.part.tobytes()], pa.binary()), pa.array([model.bias], pa.float64())], ["part", "bias"])

        got = bags.coalesce(1).mapInArrow(run, "part binary, bias double").first()
    return ToxicityModel(np.frombuffer(bytes(got["part"]), np.float32), got["bias"], bits)


def score_texts(docs: DataFrame, model: ToxicityModel, text_col: str = "text") -> DataFrame:
    """``docs`` with ``score`` in 0..1 and ``predicted`` (1 if the score is 0.5 or more)."""

    small_batches(docs.sparkSession)

    @text_udf("double")
    def score(texts: pa.Array) -> pa.Array:
        out = pa.array(model.score([t or "" for t in texts.to_pylist()]), pa.float64())
        tidy()
        return out

    rest = [c for c in docs.columns if c not in ("score", "predicted")]
    return docs.select(*rest, score(F.col(text_col)).alias("score")).withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
