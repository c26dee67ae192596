"""The corpus pipeline, stage by stage, on the smallest tables."""

import hashlib
import re
import struct

import sentencepiece

import corpus_pipeline as P
from corecomm.llm import line_dedup, minmax, phrase_index

SF = "/root/testdata/sf0.001"


def test_stages_keep_columns_and_take_effect(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    names = docs.columns
    for name, stage in P.STAGES[:-1]:
        before, docs = docs, P.materialise(stage(spark, docs, SF))
        assert docs.columns == names and docs.dtypes == before.dtypes, name
        assert docs.count() <= before.count()
    last = P.STAGES[-1][1](spark, docs, SF)
    assert last.count() == docs.count()
    bench = spark.read.parquet(f"{SF}/benchmark.parquet")
    assert phrase_index.contamination(docs, bench).where("n_hit > 0").count() == 0
    assert minmax.near_duplicates(docs).where("not kept").count() == 0
    assert line_dedup.shared_lines(docs).count() >= 0


def lines_by_hand(rows):
    key = lambda x: "".join(c.lower() if "A" <= c <= "Z" else c for c in x.strip(" \t\n\x0b\x0c\r"))
    holders = {}
    for i, t in rows:
        for k in {key(x) for x in (t or "").split("\n")}:
            if len(k) >= 40:
                holders.setdefault(k, []).append(i)
    last = {k: max((i for i in v if i is not None), default=None) for k, v in holders.items() if len(v) >= 5}
    return [(i, t if t is None else "\n".join(x for x in t.split("\n") if last.get(key(x)) in (None, i) or key(x) not in last)) for i, t in rows]


def one_of_each_by_hand(rows):
    sets = []
    for _, t in rows:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} if w else set())
    comp = list(range(len(rows)))
    find = lambda i: i if comp[i] == i else find(comp[i])
    for a in range(len(rows)):
        for b in range(a):
            if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                comp[find(a)] = find(b)
    groups = {}
    for i, s in enumerate(sets):
        groups.setdefault(find(i) if s else ("bare", i), []).append(i)
    return sorted(min((rows[i][0] is None, rows[i][0] or 0) for i in g) for g in groups.values())


def clean_by_hand(rows, items):
    words = lambda t: [w for w in re.split("[\\x00-\\x2F\\x3A-\\x40\\x5B-\\x60\\x7B-\\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")) if w]
    windows = set()
    for t in items:
        w = words(t)
        windows |= {tuple(w[j : j + 10]) for j in range(max(1, len(w) - 9))} if w else set()
    sizes = {len(w) for w in windows}
    return [(i, t) for i, t in rows if not any(tuple(w[j : j + k]) in windows for w in [words(t)] for k in sizes for j in range(len(w) - k + 1))]


def test_stages_against_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    line = "This very line stands in more than five documents of the table."
    odd = [(None, f"{line}\nalone and without a number {w}") for w in ("one", "two")] + [(900_000 + i, f"{line}\nnumber {i}\n  {line.upper()} ") for i in range(6)] + [(900_010, None), (900_011, ""), (900_003, f"{line}\nnumber 3")]
    docs = docs.unionByName(spark.createDataFrame([(i, t, "en", None, None) for i, t in odd], docs.schema)).repartition(5)
    pairs = lambda df: sorted(((r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()), key=str)
    stage = dict(P.STAGES)
    rows = pairs(docs)
    docs = P.materialise(stage["line dedup"](spark, docs, SF))
    assert pairs(docs) == sorted(lines_by_hand(rows), key=str)
    rows, docs = pairs(docs), P.materialise(stage["near-dedup"](spark, docs, SF))
    assert sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in docs.collect()) == one_of_each_by_hand(rows)
    rows, docs = pairs(docs), P.materialise(stage["decontamination"](spark, docs, SF))
    assert pairs(docs) == clean_by_hand(rows, [r["text"] for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()])
    model = sentencepiece.SentencePieceProcessor(model_file=P.model_file())
    want = []
    for i, t in pairs(docs):
        ids = [model.bos_id(), *model.encode(t or ""), model.eos_id()]
        want.append((i, len(ids), hashlib.sha256(struct.pack(f"<{len(ids)}I", *ids)).hexdigest(), hashlib.sha256(model.decode(ids).encode()).hexdigest()))
    got = [(r["doc_id"], r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in stage["encoding"](spark, docs, SF).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)


def test_run(spark):
    assert P.run(spark, SF).columns == ["doc_id", "lang", "source", "n_tokens", "ids_sha256", "decoded_sha256"]
    assert len(P.STAGES) == 5 and P.ORACLE_SQL is None


def test_empty_documents(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(0)
    for _, stage in P.STAGES:
        docs = P.materialise(stage(spark, docs, SF))
        assert docs.count() == 0
