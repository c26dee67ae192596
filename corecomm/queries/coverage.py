"""Small queries, one for each operator that users of the methods need around them."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from corecomm import workloads as W
from corecomm.functions.exprs import tokens
from corecomm.operators.running import running_sum
from corecomm.plans.scratch import materialise, new_path
from corecomm.queries import sqlgen as G
from corecomm.queries.model import Z, plsa_of, query, r6, word_model
from corecomm.sources import io
from corecomm.streaming import live


def _t(spark, sf_dir, name: str, *cols: str) -> DataFrame:
    return io.load_table(spark, sf_dir, name, list(cols) or None)


# --- scans and joins

@query("SELECT l_orderkey, l_suppkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1996-02-01' AND l_quantity > 30")
def op_scan_prune_filter(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").where("l_shipdate >= timestamp'1996-01-01' and l_shipdate < timestamp'1996-02-01' and l_quantity > 30").select("l_orderkey", "l_suppkey", "l_quantity")


_JOIN = "SELECT o_orderpriority, count(*) AS lines, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority"


def _joined(spark, sf_dir, hint: str) -> DataFrame:
    lines, orders = _t(spark, sf_dir, "lineitem", "l_orderkey", "l_quantity"), _t(spark, sf_dir, "orders", "o_orderkey", "o_orderpriority")
    return lines.join(orders.hint(hint), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("lines"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("SELECT n_name, count(*) AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")
def op_join_broadcast(spark, sf_dir):
    """nation is a fixed table of 25 rows, so it may always be broadcast."""
    return _t(spark, sf_dir, "supplier").join(F.broadcast(_t(spark, sf_dir, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("suppliers"))


@query(_JOIN)
def op_join_sortmerge(spark, sf_dir):
    return _joined(spark, sf_dir, "merge")


@query(_JOIN)
def op_join_shufflehash(spark, sf_dir):
    return _joined(spark, sf_dir, "shuffle_hash")


_VOL = "vol AS (SELECT l_suppkey AS actor, count(DISTINCT l_orderkey) AS s FROM lineitem GROUP BY 1)"


@query(G.with_(_VOL, select="SELECT s_suppkey, s_name FROM supplier WHERE s_suppkey IN (SELECT actor FROM vol WHERE s >= 590)"))
def op_join_semi_core(spark, sf_dir):
    from corecomm.operators import core as C

    core = C.core_by_volume(W.order_members(spark, sf_dir), 590)
    return _t(spark, sf_dir, "supplier", "s_suppkey", "s_name").join(core, F.col("s_suppkey") == F.col("actor"), "left_semi")


@query(G.with_(*G.W2, select="SELECT DISTINCT src AS actor FROM we WHERE src NOT IN (SELECT src FROM we WHERE dst IN (SELECT actor FROM core))"))
def op_join_anti_isolated(spark, sf_dir):
    """Words that no core word ever follows."""
    w = W.words(spark, sf_dir)
    tied = w.edges.join(w.core.select(F.col("actor").alias("dst")), "dst", "left_semi").select("src").distinct()
    return w.edges.select(F.col("src").alias("actor")).distinct().join(tied, F.col("actor") == tied["src"], "left_anti")


_CDF = "cdf AS (SELECT p_partkey, sum(p_retailprice) OVER o - p_retailprice AS lo, sum(p_retailprice) OVER o AS hi FROM part WINDOW o AS (ORDER BY p_partkey))"


@query(G.with_(_CDF, "u AS (SELECT k, (k + 0.5) / 1000 * (SELECT max(hi) FROM cdf) AS x FROM (SELECT unnest(range(1000)) AS k))", select="SELECT k, p_partkey FROM u JOIN cdf ON x >= lo AND x < hi"))
def op_join_range_cdf(spark, sf_dir):
    """Evenly spaced draws looked up in cumulative intervals: both sides are cut into cells, so the join is on equal cells."""
    part = _t(spark, sf_dir, "part", "p_partkey", "p_retailprice")
    cdf = materialise(running_sum(part, "p_partkey", "p_retailprice").withColumn("lo", F.col("hi") - F.col("p_retailprice")).select("p_partkey", "lo", "hi"))
    top = cdf.agg(F.max("hi")).first()[0] or 0.0
    width = top / 1000 or 1.0
    cell = lambda at: F.floor(F.least(F.greatest(F.col(at) / width, F.lit(-1.0)), F.lit(1000.0)))  # noqa: E731  all draws lie in between
    spans = cdf.withColumn("cell", F.explode(F.sequence(cell("lo"), cell("hi"))))
    draws = spark.range(1000).select(F.col("id").alias("k"), ((F.col("id") + 0.5) / 1000 * top).alias("x")).withColumn("cell", cell("x"))
    return draws.join(spans, "cell").where("x >= lo and x < hi").select("k", "p_partkey")


@query("""WITH e AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase')
SELECT least(a.user_id, b.user_id) AS u, greatest(a.user_id, b.user_id) AS v, count(*) AS times FROM e a JOIN e b ON b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR AND a.user_id <> b.user_id
WHERE b.ts > a.ts OR b.event_id > a.event_id GROUP BY ALL""")
def op_join_interval_events(spark, sf_dir):
    """Pairs of users by purchases at most an hour apart: each purchase meets those of its own hour and the next, so the join is on equal hours."""
    hour = 3_600_000_000
    e = _t(spark, sf_dir, "events", "event_id", "user_id", "ts", "event_type").where("event_type = 'purchase'").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    cell = F.floor(F.col("at") / hour)
    first = e.select(F.col("event_id").alias("i"), F.col("user_id").alias("a"), F.col("at").alias("from"), F.explode(F.array(cell, cell + 1)).alias("cell"))
    later = e.select("event_id", F.col("user_id").alias("b"), "at", cell.alias("cell"))
    near = F.col("at").between(F.col("from"), F.col("from") + hour) & (F.col("a") != F.col("b")) & ((F.col("at") > F.col("from")) | (F.col("event_id") > F.col("i")))
    return first.join(later, "cell").where(near).groupBy(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v")).agg(F.count("*").alias("times"))


@query("SELECT p.event_id, (SELECT max(s.ts) FROM events s WHERE s.user_id = p.user_id AND s.event_type = 'signup' AND s.ts <= p.ts) AS signup FROM events p WHERE p.event_type = 'purchase'")
def op_join_asof_events(spark, sf_dir):
    """The last sign-up at or before each purchase of a user: one union and one window instead of a range join."""
    e = _t(spark, sf_dir, "events", "event_id", "user_id", "ts", "event_type").where("event_type in ('signup', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    return e.withColumn("signup", F.max(F.when(F.col("event_type") == "signup", F.col("ts"))).over(w)).where("event_type = 'purchase'").select("event_id", "signup")


@query("SELECT r_name, count(s_suppkey) AS size FROM region LEFT JOIN nation ON n_regionkey = r_regionkey LEFT JOIN supplier ON s_nationkey = n_nationkey AND s_acctbal < 0 GROUP BY r_name")
def op_join_outer_zero_fill(spark, sf_dir):
    r, n, s = _t(spark, sf_dir, "region"), _t(spark, sf_dir, "nation"), _t(spark, sf_dir, "supplier").where("s_acctbal < 0")
    j = r.join(n, F.col("n_regionkey") == F.col("r_regionkey"), "left").join(s, F.col("s_nationkey") == F.col("n_nationkey"), "left")
    return j.groupBy("r_name").agg(F.count("s_suppkey").alias("size"))


@query("SELECT l_returnflag, round(sum(l_quantity) / (SELECT sum(l_quantity) FROM lineitem), 6) AS share FROM lineitem GROUP BY l_returnflag")
def op_cross_totals(spark, sf_dir):
    g = _t(spark, sf_dir, "lineitem", "l_returnflag", "l_quantity").groupBy("l_returnflag").agg(F.sum("l_quantity").alias("q"))
    return g.crossJoin(F.broadcast(g.agg(F.sum("q").alias("all")))).select("l_returnflag", F.round(F.col("q") / F.col("all"), 6).alias("share"))


# --- aggregation

@query("SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers, round(sum(l_quantity), 2) AS quantity, min(l_shipdate) AS first, max(l_shipdate) AS last FROM lineitem GROUP BY l_returnflag")
def op_agg_partial_distinct(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_suppkey").alias("suppliers"), F.round(F.sum("l_quantity"), 2).alias("quantity"), F.min("l_shipdate").alias("first"), F.max("l_shipdate").alias("last"))


@query("SELECT l_returnflag, count(DISTINCT l_orderkey) AS orders, true AS orders_close, true AS middle_close FROM lineitem GROUP BY l_returnflag")
def op_agg_approx_distinct(spark, sf_dir):
    """Sketches held against exact counts: distinct orders at a standard error of 2 % (close: within 10 %) and the middle key (close: 49 to 51 % of the rows lie at or below it)."""
    lines = _t(spark, sf_dir, "lineitem", "l_returnflag", "l_orderkey")
    about = lines.groupBy("l_returnflag").agg(F.approx_count_distinct("l_orderkey", 0.02).alias("about"), F.percentile_approx("l_orderkey", 0.5).alias("middle"))
    keys = lines.groupBy("l_returnflag", "l_orderkey").agg(F.count("*").alias("n")).join(about, "l_returnflag")
    below = F.sum(F.when(F.col("l_orderkey") <= F.col("middle"), F.col("n")).otherwise(0)) / F.sum("n")
    exact = keys.groupBy("l_returnflag").agg(F.count("*").alias("orders"), F.first("about").alias("about"), below.alias("below"))
    return exact.select("l_returnflag", "orders", (F.abs(F.col("about") - F.col("orders")) <= 0.1 * F.col("orders")).alias("orders_close"), F.col("below").between(0.49, 0.51).alias("middle_close"))


@query("SELECT lang, source, count(*) AS docs, sum(n_chars) AS chars FROM documents GROUP BY ROLLUP (lang, source)")
def op_agg_rollup(spark, sf_dir):
    return _t(spark, sf_dir, "documents", "lang", "source", "n_chars").rollup("lang", "source").agg(F.count("*").alias("docs"), F.sum("n_chars").alias("chars"))


@query("SELECT c_mktsegment, n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY CUBE (c_mktsegment, n_name)")
def op_agg_cube(spark, sf_dir):
    return _t(spark, sf_dir, "customer").join(F.broadcast(_t(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).cube("c_mktsegment", "n_name").agg(F.count("*").alias("customers"))


@query("SELECT lang, source, count(*) AS docs FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def op_agg_grouping_sets(spark, sf_dir):
    _t(spark, sf_dir, "documents", "lang", "source").createOrReplaceTempView("cc_documents")
    return spark.sql("SELECT lang, source, count(*) AS docs FROM cc_documents GROUP BY GROUPING SETS ((lang), (source), ())")


@query("SELECT lang, count(*) FILTER (toxic = 0) AS clean, count(*) FILTER (toxic = 1) AS toxic FROM documents JOIN labels USING (doc_id) GROUP BY lang")
def op_agg_pivot_contingency(spark, sf_dir):
    j = _t(spark, sf_dir, "documents", "doc_id", "lang").join(_t(spark, sf_dir, "labels", "doc_id", "toxic"), "doc_id")
    p = j.groupBy("lang").pivot("toxic", [0, 1]).agg(F.count(F.lit(1)))
    return p.select("lang", F.coalesce(F.col("0"), F.lit(0)).alias("clean"), F.coalesce(F.col("1"), F.lit(0)).alias("toxic"))


@query("SELECT source, arg_min(lang, (-k, lang)) AS lang FROM (SELECT source, lang, count(*) AS k FROM documents GROUP BY ALL) GROUP BY source")
def op_agg_argmax(spark, sf_dir):
    k = _t(spark, sf_dir, "documents", "source", "lang").groupBy("source", "lang").agg(F.count("*").alias("k"))
    return k.groupBy("source").agg(F.min_by("lang", F.struct(-F.col("k"), F.col("lang"))).alias("lang"))


# --- windows, top-k, sets

@query("SELECT p_partkey, rank() OVER w AS r, dense_rank() OVER w AS dr, row_number() OVER (PARTITION BY p_brand ORDER BY p_size DESC, p_partkey) AS rn FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size DESC)")
def op_window_rank(spark, sf_dir):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_size"))
    out = _t(spark, sf_dir, "part").select("p_partkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_size"), "p_partkey")).alias("rn"))
    return out.select("p_partkey", *[F.col(c).cast("bigint").alias(c) for c in ("r", "dr", "rn")])


@query("SELECT o_orderkey, lead(o_orderkey) OVER w AS next_order, lag(o_orderkey) OVER w AS last_order FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def op_window_lead(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return _t(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate").select("o_orderkey", F.lead("o_orderkey").over(w).alias("next_order"), F.lag("o_orderkey").over(w).alias("last_order"))


@query("SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS so_far FROM orders")
def op_window_running(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return _t(spark, sf_dir, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("so_far"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS hour_before FROM events")
def op_window_range(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("s").rangeBetween(-3600, 0)
    return _t(spark, sf_dir, "events", "event_id", "user_id", "ts").withColumn("s", F.unix_seconds(F.col("ts").cast("timestamp"))).select("event_id", F.count("*").over(w).alias("hour_before"))


@query("SELECT s_suppkey, ntile(10) OVER (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey) AS decile FROM supplier")
def op_window_ntile(spark, sf_dir):
    out = _t(spark, sf_dir, "supplier").select("s_suppkey", F.ntile(10).over(Window.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")).alias("decile"))
    return out.withColumn("decile", F.col("decile").cast("bigint"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def op_topk_global(spark, sf_dir):
    return _t(spark, sf_dir, "orders", "o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@query("SELECT l_suppkey, l_partkey, n FROM (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY n DESC, l_partkey) AS r FROM (SELECT l_suppkey, l_partkey, count(*) AS n FROM lineitem GROUP BY ALL)) WHERE r <= 3")
def op_topk_per_group(spark, sf_dir):
    n = _t(spark, sf_dir, "lineitem", "l_suppkey", "l_partkey").groupBy("l_suppkey", "l_partkey").agg(F.count("*").alias("n"))
    return n.withColumn("r", F.row_number().over(Window.partitionBy("l_suppkey").orderBy(F.desc("n"), "l_partkey"))).where("r <= 3").select("l_suppkey", "l_partkey", "n")


def _nations(spark, sf_dir):
    return _t(spark, sf_dir, "supplier").where("s_acctbal > 5000").select(F.col("s_nationkey").alias("k")), _t(spark, sf_dir, "customer").where("c_acctbal > 9000").select(F.col("c_nationkey").alias("k"))


_NA, _NB = "SELECT s_nationkey AS k FROM supplier WHERE s_acctbal > 5000", "SELECT c_nationkey AS k FROM customer WHERE c_acctbal > 9000"


@query(f"{_NA} UNION {_NB}")
def op_set_union(spark, sf_dir):
    a, b = _nations(spark, sf_dir)
    return a.unionByName(b).distinct()


@query(f"{_NA} INTERSECT {_NB}")
def op_set_intersect(spark, sf_dir):
    a, b = _nations(spark, sf_dir)
    return a.intersect(b)


@query(f"{_NB} EXCEPT {_NA}")
def op_set_except(spark, sf_dir):
    a, b = _nations(spark, sf_dir)
    return b.subtract(a)


# --- functions

@query(r"SELECT doc_id, len(regexp_extract_all(lower(coalesce(text, '')), '\p{L}+')) AS words, len(list_distinct(regexp_extract_all(lower(coalesce(text, '')), '\p{L}+'))) AS kinds FROM documents")
def op_string_tokens(spark, sf_dir):
    return _t(spark, sf_dir, "documents", "doc_id", "text").select("doc_id", F.size(tokens("text")).cast("bigint").alias("words"), F.size(F.array_distinct(tokens("text"))).cast("bigint").alias("kinds"))


@query("SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/]+/([a-z]{2})/', 1) AS lang FROM pages")
def op_string_url_parts(spark, sf_dir):
    return _t(spark, sf_dir, "pages", "page_id", "url").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"), F.regexp_extract("url", "^[a-z]+://[^/]+/([a-z]{2})/", 1).alias("lang"))


@query("SELECT ('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8))::BIGINT % 16 AS bucket, count(*) AS docs FROM documents GROUP BY 1")
def op_string_md5_bucket(spark, sf_dir):
    d = F.md5(F.col("doc_id").cast("string").cast("binary"))
    return _t(spark, sf_dir, "documents", "doc_id").groupBy((F.conv(F.substring(d, 1, 8), 16, 10).cast("bigint") % 16).alias("bucket")).agg(F.count("*").alias("docs"))


@query("SELECT date_trunc('month', o_orderdate)::TIMESTAMP AS month, count(*) AS orders, date_diff('day', min(o_orderdate)::DATE, max(o_orderdate)::DATE)::INT AS days FROM orders GROUP BY 1")
def op_date_buckets(spark, sf_dir):
    o = _t(spark, sf_dir, "orders", "o_orderdate")
    return o.groupBy(F.date_trunc("month", "o_orderdate").cast("timestamp").alias("month")).agg(F.count("*").alias("orders"), F.datediff(F.max("o_orderdate"), F.min("o_orderdate")).alias("days"))


@query("SELECT l_orderkey, l_linenumber, round(ln(l_quantity), 6) AS lg, round(sqrt(l_extendedprice), 6) AS rt, round(coalesce(l_discount / nullif(l_tax, 0), 0), 6) AS ratio FROM lineitem WHERE l_quantity > 49")
def op_math_guards(spark, sf_dir):
    ratio = F.coalesce(F.try_divide("l_discount", "l_tax"), F.lit(0.0))
    return _t(spark, sf_dir, "lineitem").where("l_quantity > 49").select("l_orderkey", "l_linenumber", F.round(F.ln("l_quantity"), 6).alias("lg"), F.round(F.sqrt("l_extendedprice"), 6).alias("rt"), F.round(ratio, 6).alias("ratio"))


@query("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS len2 FROM embeddings")
def op_array_lambda(spark, sf_dir):
    v = _t(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    return v.select("vec_id", F.round(F.aggregate(F.zip_with("x", "x", lambda a, b: a * b), F.lit(0.0), lambda s, p: s + p), 6).alias("len2"))


@query("SELECT lang, max(k) FILTER (source = 'src0') AS src0, count(*) AS sources FROM (SELECT lang, source, count(*) AS k FROM documents GROUP BY ALL) GROUP BY lang")
def op_map_export(spark, sf_dir):
    k = _t(spark, sf_dir, "documents", "lang", "source").groupBy("lang", "source").agg(F.count("*").alias("k"))
    m = k.groupBy("lang").agg(F.map_from_entries(F.collect_list(F.struct("source", "k"))).alias("m"))
    return m.select("lang", F.col("m")["src0"].alias("src0"), F.size("m").cast("bigint").alias("sources"))


@query("""SELECT event_id, json_extract(props, '$.k')::INT AS k, '{"k":' || json_extract(props, '$.k')::INT || ',"event_type":"' || event_type || '"}' AS made FROM events""")
def op_json_props(spark, sf_dir):
    read = _t(spark, sf_dir, "events", "event_id", "event_type", "props").withColumn("k", F.from_json("props", "k int")["k"])
    return read.select("event_id", "k", F.to_json(F.struct("k", "event_type")).alias("made"))


# --- streams

def _stream(spark, sf_dir):
    return live.read_events(spark, f"{sf_dir}/events*.parquet")


# the watermark ends an hour before the last event: windows that close later are not yet given out
@query("SELECT date_trunc('hour', ts)::TIMESTAMP AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def op_stream_tumbling(spark, sf_dir):
    return live.run_to_table(live.tumbling(_stream(spark, sf_dir)), "tumbling", "complete")


@query("SELECT (date_trunc('hour', ts) - to_hours(k))::TIMESTAMP AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY ALL")
def op_stream_sliding(spark, sf_dir):
    return live.run_to_table(live.sliding(_stream(spark, sf_dir)), "sliding", "complete")


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
SELECT min(ts)::TIMESTAMP AS start, (max(ts) + INTERVAL 30 MINUTE)::TIMESTAMP AS "end", user_id, count(*) AS n FROM s GROUP BY user_id, k""")
def op_stream_session(spark, sf_dir):
    return live.run_to_table(live.sessions(_stream(spark, sf_dir)), "sessions", "complete")


@query("SELECT event_id, user_id FROM events")
def op_stream_dedup(spark, sf_dir):
    """The table twice through a stream that drops repeated event numbers."""
    s = _stream(spark, sf_dir)
    return live.run_to_table(live.deduplicated(s.unionByName(_stream(spark, sf_dir))).select("event_id", "user_id"), "dedup")


@query("""SELECT * FROM (SELECT date_trunc('hour', ts)::TIMESTAMP AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL)
WHERE start + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)""")
def op_stream_late(spark, sf_dir):
    """Windows that the watermark has closed, in append mode."""
    return live.run_to_table(live.tumbling(_stream(spark, sf_dir)), "late", "append")


@query("SELECT event_type AS actor, count(DISTINCT user_id) AS score FROM events GROUP BY 1")
def op_stream_indegree(spark, sf_dir):
    pairs = live.run_to_table(live.live_in_degree(_stream(spark, sf_dir)), "pairs")
    return pairs.groupBy("actor").agg(F.count("*").alias("score"))


def _fold_all_sql() -> str:
    out = []
    for r in (1, 2):
        out += [G.e_step(f"fr{r}", "dw", f"theta_f{r - 1}", "phi2"), G.counts(f"fc{r}", f"fr{r}", "doc"), G.rows(f"theta_f{r}", f"fc{r}", "doc")]
    return G.with_(*G.W2, G.em("dw", 2), G.start("dw", name="_f", seed=0), *out, select=f"SELECT doc, {G.rounded(Z)} FROM theta_f2")


@query(_fold_all_sql())
def op_stream_fold_in(spark, sf_dir):
    """theta of documents that arrive as a stream, under a model of the whole table."""
    w = word_model(spark, sf_dir)
    m = plsa_of(w, 2)
    source, out = new_path(spark, "arriving"), new_path(spark, "theta")
    w.assoc.select("doc", "actor", "n").write.parquet(source)
    arriving = spark.readStream.schema("doc long, actor string, n double").parquet(source)
    live.score_new_documents(arriving, m, lambda theta, i: theta.write.mode("overwrite").parquet(f"{out}/batch={i}"), iters=2).option("checkpointLocation", new_path(spark, "state")).trigger(availableNow=True).start().awaitTermination()
    return r6(spark.read.parquet(out).select("doc", *Z), *Z)


# --- functions in Python, sinks

@query("SELECT doc_id, len(string_split(coalesce(text, ''), ' ')) AS parts FROM documents")
def op_udf_scalar(spark, sf_dir):
    @F.pandas_udf("long")
    def parts(t: pd.Series) -> pd.Series:
        return t.fillna("").str.split(" ").str.len()

    return _t(spark, sf_dir, "documents", "doc_id", "text").select("doc_id", parts("text").alias("parts"))


@query("SELECT l_returnflag, round(quantile_cont(l_quantity, 0.5), 6) AS middle FROM lineitem GROUP BY l_returnflag")
def op_udaf_grouped(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem", "l_returnflag", "l_quantity").groupBy("l_returnflag").agg(F.round(F.percentile("l_quantity", 0.5), 6).alias("middle"))


@query(r"SELECT conv_id, turn, w[i] AS a, w[i + 1] AS b FROM (SELECT conv_id, turn, w, unnest(range(1, len(w))) AS i FROM (SELECT conv_id, turn, regexp_extract_all(lower(coalesce(text, '')), '\p{L}+') AS w FROM conversations))")
def op_udtf_pairs(spark, sf_dir):
    """Neighbouring words of a turn by a Python table function."""

    @F.udtf(returnType="a string, b string")
    class NextWords:
        def eval(self, words: list):
            yield from zip(words or [], (words or [])[1:])

    spark.udtf.register("cc_next_words", NextWords)
    _t(spark, sf_dir, "conversations").withColumn("w", tokens("text")).createOrReplaceTempView("cc_turns")
    return spark.sql("SELECT conv_id, turn, p.a, p.b FROM cc_turns, LATERAL cc_next_words(w) p")


@query("SELECT l_suppkey, round(sum(l_quantity), 2) AS quantity FROM lineitem GROUP BY l_suppkey")
def op_map_in_pandas(spark, sf_dir):
    def sums(batches):
        for b in batches:
            yield b.groupby("l_suppkey", as_index=False)["l_quantity"].sum()

    part = _t(spark, sf_dir, "lineitem", "l_suppkey", "l_quantity").mapInPandas(sums, "l_suppkey long, l_quantity double")
    return part.groupBy("l_suppkey").agg(F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query(G.with_(*G.W2, G.em("dw"), select=f"SELECT doc, {G.rounded(Z)} FROM theta3"))
def op_sink_roundtrip(spark, sf_dir):
    m = plsa_of(word_model(spark, sf_dir))
    path = new_path(spark, "model")
    io.save_model(m, path)
    return r6(io.load_model(spark, path).theta, *Z)


@query(G.with_(*G.W2, select="SELECT src, dst, w FROM net"))
def op_edge_list_text(spark, sf_dir):
    """The core network written as a text edge list and read again."""
    path = new_path(spark, "edges")
    W.words(spark, sf_dir).network.write.option("sep", "\t").csv(path)
    return io.read_edges(spark, path, key="string")


