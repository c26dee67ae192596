"""Vectors, urls, revisits and chats against brute force, and their edge cases."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from corecomm.llm import chats, projections, revisits, url_rules


def vectors_by_hand(rows, threshold):
    ok = [v is not None and label is not None and len(v) > 0 and None not in v and np.isfinite(v).all() and np.any(v) for _, v, label in rows]
    n, comp = [0] * len(rows), list(range(len(rows)))
    links = []
    for a in range(len(rows)):
        for b in range(a):
            if ok[a] and ok[b] and rows[a][2] == rows[b][2] and len(rows[a][1]) == len(rows[b][1]):
                x, y = np.array(rows[a][1], float), np.array(rows[b][1], float)
                if x @ y / np.linalg.norm(x) / np.linalg.norm(y) >= threshold:
                    links.append((a, b))
                    n[a] += 1
                    n[b] += 1
    for _ in rows:
        for a, b in links:
            comp[a] = comp[b] = min(comp[a], comp[b])
    return [(i, n[i], comp[i], comp[i] == i) for i in range(len(rows))]


@pytest.mark.parametrize("block", [1024, 7])
def test_vectors_by_hand(spark, monkeypatch, block):
    monkeypatch.setattr(projections, "BLOCK", block)
    rng = np.random.default_rng(1)
    base = rng.normal(size=(6, 8))
    rows = [(i, (base[i % 6] + rng.normal(size=8) * 0.12).astype(np.float32).tolist(), int(rng.integers(0, 2))) for i in range(150)]
    rows += [(150, None, 1), (151, [0.0] * 8, 1), (152, [float("nan")] * 8, 1), (153, rows[0][1], None), (154, rows[0][1], rows[0][2]), (155, [None] * 8, 0), (156, [], 0), (157, [float("inf")] + [0.0] * 7, 0), (158, [1.0, 2.0], 0), (159, [2.0, 4.0], 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    got = [tuple(r) for r in projections.vector_duplicates(df, 0.98).orderBy("vec_id").collect()]
    assert got == vectors_by_hand(rows, 0.98)


def test_vectors_odd_tables(spark):
    df = spark.createDataFrame([(None, [1.0, 0.0], 1, 5), (3, [1.0, 0.0], 1, 5), (3, [1.0, 0.0], 1, 5)], "vec_id long, embedding array<float>, label int, n_links int")
    got = sorted((tuple(r) for r in projections.vector_duplicates(df).collect()), key=str)
    assert got == [(3, 2, 3, True), (3, 2, 3, True), (None, 2, 3, False)]
    assert projections.vector_duplicates(df.limit(0)).count() == 0


def test_passes_grow_with_the_table():
    assert projections.passes_for(10**3, 0.98) <= projections.passes_for(10**6, 0.98) <= projections.passes_for(10**9, 0.98)


RULES = url_rules.RULES


def verdicts(spark, urls, links=()):
    pages = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string")
    edges = spark.createDataFrame(list(links), "src string, dst string")
    return [(r["rule"], r["verdict"]) for r in url_rules.judge_urls(pages, edges).orderBy("page_id").collect()]


def test_url_rules(spark):
    urls = ["http://x.example.org/es/1", "https://EXAMPLE.org/en/12?q", "http://a.org", "http://a.com/de/x", "http://a.com/fr/de/", "http://a.net/de/", None, "no-scheme.org/x", "http://badexample.org/es/", "ftp://org/"]
    assert verdicts(spark, urls) == [("example.org/es/", "block"), ("example.org/en/1", "block"), (None, "allow"), ("com/de/", "block"), ("com/fr/", "allow"), (None, "allow"), (None, "allow"), (None, "allow"), ("org/", "allow"), ("org/", "allow")]


def test_url_aliases(spark):
    urls = ["http://a.net/1", "http://b.net/1", "http://c.com/fr/1", "http://d.net/"]
    links = [("http://a.net/1", "http://b.net/1"), ("http://b.net/1", "http://hop.net/"), ("http://hop.net/", "http://z.com/de/9"), ("http://c.com/fr/1", "http://z.com/de/9"), ("http://d.net/", None), ("http://d.net/", "http://d.net/")]
    assert [v for _, v in verdicts(spark, urls, links)] == ["block", "block", "allow", "allow"]


def test_html_links(spark):
    html = ['<link rel="canonical" href="http://x.net/a">', "<META http-equiv=refresh content='0;url=http://y.net/b'>", '<a href="http://z.net/">', None, "<link rel=canonical href='/rel'>"]
    pages = spark.createDataFrame([(f"http://p{i}.net/", h) for i, h in enumerate(html)], "url string, html string")
    assert sorted(tuple(r) for r in url_rules.html_links(pages).collect()) == [("http://p0.net/", "http://x.net/a"), ("http://p1.net/", "http://y.net/b")]


def test_url_empty(spark):
    assert url_rules.judge_urls(spark.createDataFrame([], "page_id long, url string, host int, verdict int"), spark.createDataFrame([], "src string, dst string")).count() == 0


REC = "record_id long, url string, ts timestamp, kind string, status int, headers map<string,string>"


def test_revisits_by_hand(spark):
    from datetime import datetime, timedelta

    rng = random.Random(4)
    start, rows = datetime(2024, 1, 1), []
    for i in range(300):
        url = rng.choice(["http://a.org/x", "https://www.a.org/x/", "http://a.org/x?utm_source=1", "http://b.org/?q=1&a=2", "http://b.org?a=2&q=1"])
        rows.append((i, url, start + timedelta(minutes=rng.randrange(3000)), rng.choice(["response", "revisit"]), 200, {"ETag": rng.choice(['"1"', 'W/"1"', '"2"'])} if rng.random() < 0.8 else {}))
    got = {r["record_id"]: (r["source_id"], r["state"]) for r in revisits.resolve_revisits(spark.createDataFrame(rows, REC), bucket_seconds=7200).collect()}
    name = lambda u: "a" if "a.org" in u else "b"
    want = {}
    for r in rows:
        if r[3] == "revisit":
            full = max((x for x in rows if x[3] == "response" and name(x[1]) == name(r[1]) and x[2] <= r[2]), key=lambda x: (x[2], x[0]), default=None)
            if full is None:
                want[r[0]] = (None, "no_response")
            elif not r[5] or not full[5]:
                want[r[0]] = (full[0], "unchecked")
            else:
                same = r[5]["ETag"].removeprefix("W/") == full[5]["ETag"].removeprefix("W/")
                want[r[0]] = (full[0], "resolved") if same else (None, "changed")
    assert got == want


def test_revisit_headers_and_nulls(spark):
    from datetime import datetime

    t = datetime(2024, 1, 1)
    rows = [(1, "http://a.org/", t, "response", 200, {"Content-Length": "9", "ETag": '"e"', "Date": "old"}), (2, "http://a.org/", t, "revisit", 304, {"content-length": "0", "etag": '"e"', "Date": "new"}), (3, None, t, "revisit", 304, None), (4, "http://a.org/", None, "revisit", 304, {"x": "1"}), (5, "http://a.org/", t, "metadata", None, None)]
    got = {r["record_id"]: r for r in revisits.resolve_revisits(spark.createDataFrame(rows, REC)).collect()}
    assert got[2]["headers"] == {"content-length": "9", "etag": '"e"', "date": "new"} and got[2]["source_id"] == 1
    assert got[3]["state"] == got[4]["state"] == "no_response" and set(got) == {2, 3, 4}
    assert revisits.resolve_revisits(spark.createDataFrame([], REC)).count() == 0


def test_warc_round_trip(spark, tmp_path):
    body = revisits.format_record(7, "http://a.org/", "2024-01-01T00:00:00Z", "response", 200, {"ETag": '"x"'}, b"<html>\r\n\r\nhi")
    body += revisits.format_record(8, "http://a.org/", "2024-01-01T00:10:00Z", "revisit", 304, {"ETag": '"x"'}, b"")
    (tmp_path / "a.warc.gz").write_bytes(body)
    rows = revisits.read_warc(spark, str(tmp_path)).orderBy("record_id").collect()
    assert [(r["record_id"], r["kind"], r["status"], bytes(r["payload"])) for r in rows] == [(7, "response", 200, b"<html>\r\n\r\nhi"), (8, "revisit", 304, b"")]
    assert [r["state"] for r in revisits.resolve_revisits(revisits.read_warc(spark, str(tmp_path))).collect()] == ["resolved"]


CONV = "conv_id long, turn long, role string, text string"


def test_chats(spark):
    a, b, c = ("user", "hi"), ("assistant", "hello"), ("user", None)
    convs = {1: [a], 2: [a, b], 3: [a, b, c], 4: [b], 5: [a, b, c], 6: [a, c], None: [b, b]}
    rows = [(k, i, *t) for k, ts in convs.items() for i, t in enumerate(ts)]
    random.Random(0).shuffle(rows)
    got = {r["conv"]: r["chat"] for r in chats.render(chats.collapse_snapshots(spark.createDataFrame(rows, CONV))).collect()}
    # rows without an id are conversations of one turn: here equal to conversation 4, which has the smaller id
    assert set(got) == {3, 4, 6} and got[6] == "<|user|>\nhi<|end|>\n<|user|>\n<|end|>\n"
    assert chats.render(chats.collapse_snapshots(spark.createDataFrame([], CONV))).count() == 0


def test_chats_long_repeated_and_without_id(spark):
    rows = [(1, i, "user", f"turn {i % 7}") for i in range(3000)] + [(2, i, "user", f"turn {i % 7}") for i in range(2999)]
    rows += [(3, 0, "user", "same"), (3, 0, "user", "same"), (4, 0, "user", "same"), (None, 5, "user", "alone"), (None, 6, "user", "alone"), (None, None, None, None)]
    df = spark.createDataFrame(rows, CONV).withColumns({"conv": F.lit("x"), "turns": F.lit(1), "k": F.lit(2), "a": F.lit(3), "whole": F.lit(True)})
    got = sorted(((r["conv"], r["n_turns"], r["chat"][:20]) for r in chats.render(chats.collapse_snapshots(df)).collect()), key=str)
    assert [(c, n) for c, n, _ in got] == [(1, 3000), (3, 2), (None, 1), (None, 1)]


def test_url_aliases_on_random_graphs(spark):
    rng = random.Random(7)
    hosts = ["a.net", "b.com", "x.example.org", "c.org", "d.io"]
    urls = [f"http://{rng.choice(hosts)}/{rng.choice(['de/', 'fr/', 'es/', 'en/1', ''])}{i}" for i in range(60)]
    odd = lambda u: u.replace("http://", "HTTP://").replace("/", ":80/", 3).replace(":80/:80/", "//", 1) if rng.random() < 0.3 else u + "#frag" if rng.random() < 0.3 else u
    links = [(odd(rng.choice(urls)), odd(rng.choice(urls))) for _ in range(45)]
    plain = lambda u: u.split("#")[0].replace("HTTP://", "http://").replace(":80/", "/")
    near = {u: {u} for u in urls}
    for a, b in links:
        near[plain(a)].add(plain(b))
        near[plain(b)].add(plain(a))
    own = dict(zip(urls, verdicts(spark, urls)))
    want = []
    for u in urls:
        reach, todo = {u}, [u]
        while todo:
            for v in near[todo.pop()] - reach:
                reach.add(v)
                todo.append(v)
        rule, verdict = own[u]
        want.append((rule, verdict if rule else "block" if any(own[v][1] == "block" for v in reach) else "allow"))
    assert verdicts(spark, urls, links) == want


def test_chats_by_hand(spark):
    turns = spark.read.parquet("/root/testdata/sf0.01/conversations.parquet")
    by = {}
    for r in turns.orderBy("conv_id", "turn").collect():
        by.setdefault(r["conv_id"], []).append((r["role"], r["text"]))
    keep = {i for i, t in by.items() if not any(j != i and u[: len(t)] == t and (len(u) > len(t) or j < i) for j, u in by.items())}
    assert {r["conv"] for r in chats.collapse_snapshots(turns.withColumn("prefixes", F.lit(1))).collect()} == keep


def test_crowded_vectors_are_all_linked(spark):
    rng = np.random.default_rng(3)
    centre, v = rng.normal(size=32), rng.normal(size=(1500, 32))
    v = np.sqrt(0.9) * centre / np.linalg.norm(centre) + np.sqrt(0.1) * v / np.linalg.norm(v, axis=1, keepdims=True)
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    v = np.vstack([v, v[:300] + 0.1 * rng.normal(size=(300, 32)) / np.sqrt(32)])
    near = (v @ v.T) / np.outer(np.linalg.norm(v, axis=1), np.linalg.norm(v, axis=1)) >= 0.98
    want = near.sum(1) - 1
    df = spark.createDataFrame([(i, x.tolist(), 1) for i, x in enumerate(v)], "vec_id long, embedding array<double>, label int").repartition(16)
    got = {r["vec_id"]: r["n_links"] for r in projections.vector_duplicates(df, window=24).collect()}
    assert all(got[i] <= want[i] for i in got) and sum(got.values()) >= 0.999 * want.sum() > 500
