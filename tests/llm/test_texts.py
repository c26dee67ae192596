"""Line dedup, encoding, decontamination, suffix dedup, toxicity and near-dedup against brute force, and their edge cases."""

import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from corecomm.llm import line_dedup, minmax, phrase_index, pieces, suffixes, toxicity
from corecomm.llm.queries import model_file

DOCS = "doc_id long, text string"
SF = "/root/testdata/sf0.001"


def frame(spark, texts, schema=DOCS):
    return spark.createDataFrame(list(enumerate(texts)), schema)


def corpus(seed, n=40):
    rng = random.Random(seed)
    words = ["alpha", "Beta", "gamma", "delta", "épsilon", "zeta-1", "eta", "theta", "iota", "kappa"]
    base = [" ".join(rng.choice(words) + str(rng.randrange(40)) for _ in range(rng.randrange(5, 60))) for _ in range(8)]
    out = []
    for _ in range(n):
        t = rng.choice(base).split(" ")
        for _ in range(rng.randrange(0, 5)):
            t[rng.randrange(len(t))] = "new" + str(rng.randrange(1000))
        out.append(" ".join(t[rng.randrange(0, 3):]))
    return out + [None, "", "   ", "one", "two words", base[0], base[0], base[0].upper()]


# --- line dedup


def lines_by_hand(rows, min_chars, min_docs):
    key = lambda x: x.strip(" \t\n\x0b\x0c\r").translate({c: c + 32 for c in range(65, 91)})
    held = {}
    for i, t in rows:
        for k in {key(x) for x in (t or "").split("\n")}:
            if len(k) >= min_chars:
                held.setdefault(k, []).append(i)
    gone = {k: max(ids) for k, ids in held.items() if len(ids) >= min_docs}
    out = {}
    for i, t in rows:
        xs = (t or "").split("\n")
        left = [x for x in xs if key(x) not in gone or gone[key(x)] == i]
        out[i] = ("\n".join(left) if len(left) < len(xs) else t, len(xs), len(xs) - len(left))
    return out


def test_line_dedup_by_hand(spark):
    rng = random.Random(3)
    pool = ["a line that is shared by many", "A LINE that is shared by many \t", "short", "É über ligne numéro", "", "another quite long line of text"]
    texts = ["\n".join(rng.choice(pool) for _ in range(rng.randrange(1, 7))) for _ in range(30)] + [None, "", "\n\n", pool[0] + "\r"]
    got = {r[0]: tuple(r)[1:] for r in line_dedup.dedup_lines(frame(spark, texts), min_chars=10, min_docs=3).collect()}
    assert got == lines_by_hand(list(enumerate(texts)), 10, 3)


# --- encoding


def test_pieces_equal_the_library(spark):
    s = pieces.Segmenter(model_file())
    assert s.separable
    rng = random.Random(0)
    parts = ["a", "the", " ", "  ", "\n", "▁", "é", "ﬁ", "\t", "\r", "0", "12", "中", "😀", "　", "\xa0", "<s>", "<0x0A>", "\x00", "ing", " th", ".", "▁▁", " ", "é"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randrange(25))) for _ in range(400)] + ["", "x" * 5000, " " * 300, "\n" * 50]
    rows = pieces.encode_decode(frame(spark, [*texts, None]), model_file()).orderBy("doc_id").collect()
    for r, t in zip(rows, [*texts, ""]):
        ids = s.model.encode(t, add_bos=True, add_eos=True)
        assert np.frombuffer(r["ids"], "<u4").tolist() == ids
        assert r["decoded"] == s.model.decode(ids)


def test_pieces_table_stays_bounded(monkeypatch):
    monkeypatch.setattr(pieces, "TABLE_WORDS", 50)
    s = pieces.Segmenter(model_file())
    texts = [" ".join(f"w{i * 7 + j}" for j in range(40)) for i in range(30)]
    assert [np.frombuffer(x, "<u4").tolist() for x in s.encode_all(texts)] == [s.model.encode(t, add_bos=True, add_eos=True) for t in texts]


def test_ids_as_arrays_round_trip(spark):
    df = pieces.encode_texts(frame(spark, ["hello world", None]), model_file())
    back = pieces.decode_ids(df, model_file()).orderBy("doc_id").collect()
    assert [r["decoded"] for r in back] == ["hello world", ""]


# --- decontamination


def own_words(t):
    out, cur = [], ""
    for ch in (t or "") + " ":
        if ord(ch) > 127 or ch.isascii() and ch.isalnum():
            cur += ch.lower() if ch.isascii() else ch
        elif cur:
            out.append(cur)
            cur = ""
    return out


def hits_by_hand(texts, items, window):
    out = {}
    for i, t in enumerate(texts):
        w, hit, found = own_words(t), set(), []
        for j, item in items:
            v = own_words(item)
            k = min(window, len(v))
            wins = {tuple(v[p : p + k]) for p in range(len(v) - k + 1)} if v else set()
            at = [p for p in range(len(w) - k + 1) if tuple(w[p : p + k]) in wins] if k else []
            for p in at:
                hit |= set(range(p, p + k))
            if at:
                found.append(str(j))
        out[i] = (len(w), len(hit), sorted(found))
    return out


def test_contamination_by_hand(spark):
    texts = corpus(5)
    items = [(1, texts[0]), (2, texts[3].upper()), (10, "one"), (11, "two, words!"), (12, None), (13, ""), (14, "never seen here at all"), (15, " ".join(texts[7].split(" ")[2:9]))]
    texts += ["x " + texts[0] + " y " + texts[0], "one one one", "Two-Words"]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {r["doc_id"]: (r["n_words"], r["n_hit"], r["items"]) for r in phrase_index.contamination(frame(spark, texts), bench, window=4).collect()}
    assert got == hits_by_hand(texts, items, 4)
    kept = {r["doc_id"] for r in phrase_index.without_contaminated(frame(spark, texts), bench, window=4).collect()}
    assert kept == {i for i, v in got.items() if not v[1]}


def test_items_that_share_an_id_or_have_none(spark):
    texts = ["e f g h", "a b c d", "x e f g h y", "e f g h a", "f g h e", "p q r s", "k l m n o", "r s t u", None]
    for ids in ((None, None, None, None), (7, 7, 7, None), (7, 7, 8, 8)):
        items = list(zip(ids, ("a b c d", "e f g h", "k l m n o z", "q r s t u"))) + [(9, "e f g h")]
        bench = spark.createDataFrame(items, "item_id long, text string")
        got = {r["doc_id"]: (r["n_words"], r["n_hit"], r["items"]) for r in phrase_index.contamination(frame(spark, texts), bench, window=4).collect()}
        by_hand = {i: (n, hit, sorted({j for j in found if j != "None"})) for i, (n, hit, found) in hits_by_hand(texts, items, 4).items()}
        assert got == by_hand
        kept = {r["doc_id"] for r in phrase_index.without_contaminated(frame(spark, texts), bench, window=4).collect()}
        assert kept == {i for i, v in by_hand.items() if not v[1]}


def test_proximity_of_items_that_share_an_id(spark):
    docs = frame(spark, ["red x green blue", "one two", "no"])
    for i in (1, None):
        bench = spark.createDataFrame([(i, "red green blue"), (i, "one two")], "item_id long, text string")
        assert {r["item"] for r in phrase_index.proximity_matches(docs, bench, slack=2).collect()} == {i and str(i)}
        assert phrase_index.proximity_matches(docs, bench, slack=2).count() == 2


def test_proximity(spark):
    bench = spark.createDataFrame([(1, "red green blue")], "item_id long, text string")
    docs = frame(spark, ["red x green blue", "red green x x x x x x x x blue", "blue red green", "no", None])
    got = phrase_index.proximity_matches(docs, bench, slack=2)
    one = docs.selectExpr("doc_id", "xxhash64(text) h1").join(got.select("h1"), "h1")
    assert {r["doc_id"] for r in one.collect()} == {0}


# --- suffix dedup


def repeats_by_hand(texts, n):
    rows = [(t or "").encode() for t in texts]
    seen = Counter(b[i : i + n] for b in rows for i in range(len(b) - n + 1))
    out = []
    for b in rows:
        cover = bytearray(len(b))
        for i in range(len(b) - n + 1):
            if seen[b[i : i + n]] > 1:
                cover[i : i + n] = b"\1" * n
        kept = bytes(x for x, m in zip(b, cover) if not m)
        out.append((kept, len(b), len(b) - len(kept), sum(1 for i, m in enumerate(cover) if m and (i == 0 or not cover[i - 1]))))
    return out


@pytest.mark.parametrize("block", [suffixes.BLOCK_BYTES, 300])
def test_suffix_dedup_by_hand(spark, monkeypatch, block):
    monkeypatch.setattr(suffixes, "BLOCK_BYTES", block)
    texts = corpus(11, 25) + ["ab" * 80, "é" * 100, "x" * 47, "x" * 48]
    got = [tuple(r)[2:] for r in suffixes.remove_repeats(frame(spark, texts), 48).orderBy("doc_id").collect()]
    assert [(bytes(a), *b) for a, *b in got] == repeats_by_hand(texts, 48)


def test_suffix_order():
    rng = random.Random(1)
    for _ in range(200):
        s = np.array([rng.randint(1, rng.choice([1, 2, 5])) for _ in range(rng.randrange(50))], np.int64)
        assert suffixes.suffix_order(s).tolist() == sorted(range(len(s)), key=lambda i: s[i:].tolist())


# --- near-dedup


def groups_by_hand(texts, size, percent):
    sets = []
    for t in texts:
        w = (t or "").encode().lower().split()
        k = min(size, len(w))
        sets.append({tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if w else set())
    comp = list(range(len(texts)))
    changed = True
    links = [(a, b) for a in range(len(sets)) for b in range(a) if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b])]
    while changed:
        changed = False
        for a, b in links:
            m = min(comp[a], comp[b])
            changed |= comp[a] != m or comp[b] != m
            comp[a] = comp[b] = m
    return [(len(s), c, i == c) for i, (s, c) in enumerate(zip(sets, comp))]


@pytest.mark.parametrize(("seed", "pair_bucket"), [(1, 64), (2, 0), (3, 8)])
def test_near_duplicates_by_hand(spark, monkeypatch, seed, pair_bucket):
    monkeypatch.setattr(minmax, "PAIR_BUCKET", pair_bucket)
    texts = corpus(seed, 60)
    got = minmax.near_duplicates(frame(spark, texts), percent=60, shingle=2).orderBy("doc_id").collect()
    assert [(r["n_shingles"], r["component_id"], r["kept"]) for r in got] == groups_by_hand(texts, 2, 60)


def test_keep_one(spark):
    docs = spark.createDataFrame([(1, "a b c d e f"), (2, "a b c d e f"), (2, "a b c d e f"), (3, None), (3, None), (4, "x y z q r s"), (4, "x y z q r s")], DOCS)
    assert sorted(r[0] for r in minmax.keep_one(docs).collect()) == [1, 3, 3, 4]


def test_keep_one_decides_by_row(spark):
    long = "m n o p q r s t u v w x y z a b c d e f g h"
    rows = [(1, long), (None, long), (None, "one text of its own"), (None, "another text, too"), (5, "five first words here now"), (5, "five again but other words"), (6, "five first words here now"), (None, "twice here"), (None, "twice here"), (None, None), (None, "")]
    got = minmax.keep_one(spark.createDataFrame(rows, DOCS)).collect()
    want = [(1, long), (None, "one text of its own"), (None, "another text, too"), (5, "five first words here now"), (5, "five again but other words"), (None, "twice here"), (None, None), (None, "")]
    assert Counter(tuple(r) for r in got) == Counter(want)


def test_minmax_signature_estimates_similarity():
    rng = np.random.default_rng(0)
    common, own = rng.integers(0, 2**62, 400).astype(np.uint64), rng.integers(0, 2**62, (2, 100)).astype(np.uint64)
    a, b = (minmax.signature(np.concatenate((common, o)), 256) for o in own)
    assert abs((a == b).mean() - 400 / 600) < 0.08


# --- toxicity


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.fit(docs, labels)
    from pyspark.sql import functions as F

    held = toxicity.score_texts(docs.join(labels, "doc_id").where(toxicity.held_out(F.col("doc_id"))), model).select("score", "toxic").toPandas()
    rank, y = held["score"].rank(), held["toxic"]
    auc = (rank[y == 1].sum() - y.sum() * (y.sum() + 1) / 2) / (y.sum() * (len(y) - y.sum()))
    right = ((held["score"] >= 0.5) == (y == 1)).mean()
    assert auc > 0.95 and right > 0.95


def test_unseen_misspelling_scores_high():
    rng = random.Random(0)
    plain = ["house", "river", "green", "table", "window", "garden", "market", "silver"]
    bad = ["grumblefoo", "grumblefoos", "agrumblefoo"]
    text = lambda extra: " ".join([*(rng.choice(plain) for _ in range(30)), *extra])
    texts = [text([]) for _ in range(100)] + [text([rng.choice(bad)]) for _ in range(100)]
    m = toxicity.train(texts, [0] * 100 + [1] * 100, 0.5)
    s = m.score([text([]), text(["grumblefox"]), ""])
    assert s[0] < 0.5 < s[1]


def grams_by_hand(texts, bits):
    """(bucket, weight, text) of every n-gram, from the words one by one."""
    out, top = [], 2**64
    for d, t in enumerate(texts):
        words = "".join(c if ord(c) > 0xFFFF or c.isalnum() else " " for c in t.lower()).split(" ")
        words = [w for w in words if w]
        for w in words:
            code = [1, *map(ord, w), 1]
            own = []
            for n in toxicity.SIZES:
                for i in range(len(code) - n + 1):
                    h = 0
                    for c in code[i : i + n]:
                        h = (h * 0x9E3779B97F4A7C15 + c) % top
                    h = ((h ^ (h >> 29)) + n) * 0xBF58476D1CE4E5B9 % top
                    own.append(h >> (64 - bits))
            out += [(b, 1 / len(own) / len(words), d) for b in own]
    return out


def test_grams_and_scores_by_hand():
    texts = ["Hello, wörld!", "", "a bc 1x2", "😀 ok", "with a \x01 mark \x01", "\x01", "tail"] + [t for t in corpus(2, 10) if t]
    want = grams_by_hand(texts, 12)
    got = list(zip(*toxicity.grams(texts, 12)))
    assert sorted((int(b), round(float(w), 6), int(d)) for b, w, d in got) == sorted((b, round(w, 6), d) for b, w, d in want)
    model = toxicity.ToxicityModel(np.random.default_rng(0).normal(size=1 << 12).astype(np.float32), 0.25, 12)
    odds = [0.25 + sum(float(model.part[b]) * w for b, w, d in want if d == i) for i in range(len(texts))]
    assert np.allclose(model.score(texts), 1 / (1 + np.exp(-np.array(odds))), atol=1e-6)


# --- all of them on odd tables

ODD = "doc_id long, text string, lang string, n_lines string, kept int, ids int, decoded int, score string, predicted string, n int, id int, key int, cid int, h1 string, h2 string, size int, item int, component_id int"


@pytest.fixture(scope="module")
def odd(spark):
    row = lambda i, t: (i, t, None, "x", 1, 2, 3, "y", None, 4, 5, 6, 7, "a", "b", 8, 9, 10)
    long = "word " * 60_000
    return spark.createDataFrame([row(1, None), row(None, "null id here with some words"), row(2, ""), row(3, "same text twice"), row(3, "same text twice"), row(4, long), row(None, None)], ODD)


def run_all(spark, docs):
    bench = spark.createDataFrame([(1, "same text twice"), (None, "null id"), (2, None)], "item_id long, text string")
    labels = spark.createDataFrame([(1, 1, 0), (3, None, 1), (None, 1, 1)], "doc_id long, quality int, toxic int")
    return {
        "lines": line_dedup.dedup_lines(docs),
        "pieces": pieces.encode_decode(docs, model_file()),
        "phrases": phrase_index.contamination(docs, bench),
        "clean": phrase_index.without_contaminated(docs, bench),
        "suffixes": suffixes.remove_repeats(docs),
        "near": minmax.near_duplicates(docs),
        "one": minmax.keep_one(docs),
        "toxic": toxicity.score_texts(docs, toxicity.fit(docs, labels)),
    }


def test_odd_rows(spark, odd):
    n = {k: df.count() for k, df in run_all(spark, odd).items()}
    assert n == {"lines": 7, "pieces": 7, "phrases": 7, "clean": 4, "suffixes": 7, "near": 7, "one": 6, "toxic": 7}


def test_empty_table(spark, odd):
    assert all(df.count() == 0 for df in run_all(spark, odd.limit(0)).values())


def test_digest_of_packed_ids(spark):
    from pyspark.sql import functions as F

    r = pieces.encode_decode(frame(spark, ["hi there"]), model_file()).select("ids", F.sha2("ids", 256).alias("d")).first()
    assert r["d"] == hashlib.sha256(r["ids"]).hexdigest()
