"""The registered queries of these operators, one each, and DuckDB SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from corecomm.llm import chats, line_dedup, minmax, phrase_index, pieces, projections, revisits, suffixes, toxicity, url_rules


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def model_file() -> str:
    from corecomm import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def op1_minmax_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    return minmax.near_duplicates(docs, percent=85, shingle=3).drop("class_id")


def op2_projection_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return projections.vector_duplicates(_table(spark, sf_dir, "embeddings"), threshold=0.98)


def op3_phrase_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = phrase_index.contamination(_table(spark, sf_dir, "documents").select("doc_id", "text"), _table(spark, sf_dir, "benchmark"), window=10)
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


def proximity_hits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The proximity form of op3: documents that hold all terms of an item within 5 words of one alignment, with the first such alignment."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    found = phrase_index.proximity_matches(docs, _table(spark, sf_dir, "benchmark"), slack=5)
    t = F.coalesce("text", F.lit(""))
    return docs.select("doc_id", F.xxhash64(t).alias("h1"), F.xxhash64(F.lit(1), t).alias("h2")).join(found, ["h1", "h2"]).select("doc_id", "item", F.col("near").cast("long").alias("near"))


def op4_piece_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = pieces.encode_decode(_table(spark, sf_dir, "documents").select("doc_id", "text"), model_file())
    return done.select("doc_id", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


#: The captures made of a page: number, every how many pages, seconds after the page's time, and what tells the tags of its responses apart.
RESPONSES = ((0, 1, 0, ""), (1, 3, 1200, "-2"), (2, 6, 1200, "-3"))
REVISITS = ((3, 7, -600), (4, 1, 1800), (5, 5, 259_200))


def capture_records(pages: DataFrame) -> DataFrame:
    """Captures made from ``pages``, several of each url, so that a revisit has responses to choose from.

    Times follow the page number, a minute a page. Every page has a full response; every third a second one 20 minutes later, and
    every sixth a third at the same time as the second, of which the larger record number counts. 304 revisits come 10 minutes
    before all of them (every seventh page), after half an hour (all) and after three days (every fifth). A revisit sends the tag
    of the page's latest response, but for every fourth page, where it is another, and every fifth, where it sends none: of these the
    odd ones send a date of last change, which differs from the stored one on every third page.
    """
    page = F.col("page_id")
    every = lambda n: F.lit(True) if n == 1 else page % n == 0
    tag = lambda mark: F.concat(F.lit('"'), "digest", mark, F.lit('"'))
    day = lambda add: F.concat(F.lit("day "), ((page + add) % 9).cast("string"))
    newest = F.when(page % 6 == 0, RESPONSES[2][3]).when(page % 3 == 0, RESPONSES[1][3]).otherwise(RESPONSES[0][3])
    sent = F.when(page % 4 == 0, F.lit('"other"')).otherwise(F.concat(F.lit("W/"), tag(newest)))
    moved = F.when(page % 3 == 0, 1).otherwise(0)
    none = F.create_map().cast("map<string,string>")
    validator = F.when(page % 10 == 0, none).when(page % 5 == 0, F.create_map(F.lit("Last-Modified"), day(moved))).otherwise(F.create_map(F.lit("ETag"), sent))

    def record(number: int, n: int, seconds: int, kind: str, status: int, size: Column, more: Column) -> Column:
        at = F.lit(1_700_000_000 + seconds) + page * 60
        headers = F.map_concat(F.create_map(F.lit("Date"), at.cast("string"), F.lit("Content-Length"), size.cast("string")), more)
        made = F.struct((page * 8 + number).alias("record_id"), F.timestamp_seconds(at).alias("ts"), F.lit(kind).alias("kind"), F.lit(status).alias("status"), headers.alias("headers"))
        return F.when(every(n), made)

    full = [record(k, n, s, "response", 200, F.col("size"), F.create_map(F.lit("ETag"), tag(F.lit(mark)), F.lit("Last-Modified"), day(0))) for k, n, s, mark in RESPONSES]
    again = [record(k, n, s, "revisit", 304, F.lit(0), validator) for k, n, s in REVISITS]
    html = F.coalesce("html", F.lit(""))
    read = pages.select("page_id", "url", F.md5(html).alias("digest"), F.octet_length(html).alias("size"))
    records = F.filter(F.array(*full, *again), lambda r: r.isNotNull())
    return read.select("url", F.explode(records).alias("r")).select("r.record_id", "url", "r.ts", "r.kind", "r.status", "r.headers")


def op5_revisit_resolution(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = revisits.resolve_revisits(capture_records(_table(spark, sf_dir, "pages")))
    head = lambda name: F.col("headers")[name]
    return found.select("record_id", "source_id", "state", head("etag").alias("etag"), head("date").alias("date"), head("content-length").alias("content_length"))


def op6_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = suffixes.remove_repeats(_table(spark, sf_dir, "documents").select("doc_id", "text"), length=400)
    return done.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"), (F.col("n_removed") > 0).alias("changed"))


def logged_turns(turns: DataFrame) -> DataFrame:
    """``conversations`` as a log of cumulative snapshots: each conversation, its first half (rounded up) and all but its last turn.

    Snapshots get ids of their own: 1,000,000 for the half and 2,000,000 for the rest are added to the conversation's id.
    """
    order = Window.partitionBy("conv_id").orderBy("turn", F.coalesce("role", F.lit("")), F.coalesce("text", F.lit("")))
    placed = turns.select("conv_id", "turn", "role", "text", F.row_number().over(order).alias("k")).join(turns.groupBy("conv_id").agg(F.count("*").alias("n")), "conv_id")
    states = F.filter(F.array(F.lit(0), F.when(F.col("k") <= F.ceil(F.col("n") / 2), F.lit(1_000_000)), F.when(F.col("k") < F.col("n"), F.lit(2_000_000))), lambda x: x.isNotNull())
    return placed.select("conv_id", "turn", "role", "text", F.explode(states).alias("add")).select((F.col("conv_id") + F.col("add")).alias("conv_id"), "turn", "role", "text")


def op7_chat_snapshots(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = chats.render(chats.collapse_snapshots(logged_turns(_table(spark, sf_dir, "conversations"))))
    return done.select(F.col("conv").alias("conv_id"), "n_turns", "chat")


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    model = toxicity.fit(docs, _table(spark, sf_dir, "labels"))
    done = toxicity.score_texts(docs, model)
    return done.select("doc_id", toxicity.held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")


def op9_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = _table(spark, sf_dir, "pages")
    return url_rules.judge_urls(pages.select("page_id", "url"), url_rules.html_links(pages)).select("page_id", "host", "path", "rule", "verdict")


def made_links(pages: DataFrame) -> DataFrame:
    """Redirects made from ``pages``, which holds none: of every five pages, by number, the first and the third lead to one hop, written in two ways."""
    five = F.floor(F.col("page_id") / 5).cast("string")
    hop = F.when(F.col("page_id") % 5 == 0, F.concat(F.lit("http://hop"), five, F.lit(".net/"))).otherwise(F.concat(F.lit("HTTP://Hop"), five, F.lit(".NET:80#top")))
    return pages.where("page_id % 5 in (0, 2)").select(F.col("url").alias("src"), hop.alias("dst"))


def url_aliases_made(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rules of op9 over ``pages`` with made redirects, so that aliases carry verdicts; without the rule that allows all of org."""
    pages = _table(spark, sf_dir, "pages")
    rules = tuple(r for r in url_rules.RULES if r[1] != "org")
    return url_rules.judge_urls(pages.select("page_id", "url"), made_links(pages), rules).select("page_id", "rule", "verdict")


def near_vectors_made(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op2 over ``embeddings`` and two turned copies of each, one nearer than the threshold and one about as far."""
    base = _table(spark, sf_dir, "embeddings").withColumn("embedding", F.col("embedding").cast("array<double>"))
    turned = lambda add, by: base.select((F.col("vec_id") + add).alias("vec_id"), F.zip_with("embedding", F.reverse("embedding"), lambda x, y: x + F.lit(by) * y).alias("embedding"), "label")
    return projections.vector_duplicates(base.select("vec_id", "embedding", "label").unionByName(turned(1_000_000, 0.1)).unionByName(turned(2_000_000, 0.2)), threshold=0.98)


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = line_dedup.dedup_lines(_table(spark, sf_dir, "documents").select("doc_id", "text"), min_chars=40, min_docs=5)
    return done.select("doc_id", "n_lines", "n_dropped", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


QUERIES = {f.__name__: f for f in (op1_minmax_dedup, op2_projection_dedup, op3_phrase_decontamination, op4_piece_table, op5_revisit_resolution, op6_suffix_dedup, op7_chat_snapshots, op8_toxicity, op9_url_rules, op10_line_dedup, url_aliases_made, near_vectors_made, proximity_hits)}

_LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

_COMPONENTS = """
  reach(id, other) AS (
    SELECT id, id FROM nodes
    UNION
    SELECT r.id, l.b FROM reach r JOIN links l ON l.a = r.other
  ), comp AS (SELECT id, min(other) AS component_id FROM reach GROUP BY id)
"""

SQL = {
    "op1_minmax_dedup": f"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(regexp_split_to_array({_LOWER.format("coalesce(text, '')")}, '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS w FROM documents
), s AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i + 2], ' '))) END AS sh FROM w
), e AS (SELECT doc_id, unnest(sh) AS g FROM s),
n AS (SELECT doc_id, len(sh) AS n FROM s),
p AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM e x JOIN e y ON x.g = y.g AND x.doc_id <> y.doc_id GROUP BY ALL),
links AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 85 * (x.n + y.n - c)),
nodes AS (SELECT doc_id AS id FROM n), {_COMPONENTS}
SELECT doc_id, CAST(n AS BIGINT) AS n_shingles, component_id, doc_id = component_id AS kept FROM n JOIN comp ON id = doc_id
""",
    "op2_projection_dedup": f"""
WITH RECURSIVE v AS (
  SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS v FROM embeddings
  WHERE label IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
    AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), links AS (
  SELECT x.vec_id AS a, y.vec_id AS b FROM v x JOIN v y ON x.label = y.label AND x.vec_id <> y.vec_id AND len(x.v) = len(y.v)
  WHERE list_cosine_similarity(x.v, y.v) >= 0.98
), nodes AS (SELECT vec_id AS id FROM embeddings), {_COMPONENTS},
k AS (SELECT a, count(*) AS n FROM links GROUP BY a)
SELECT vec_id, CAST(coalesce(n, 0) AS BIGINT) AS n_links, component_id, vec_id = component_id AS kept
FROM embeddings JOIN comp ON id = vec_id LEFT JOIN k ON a = vec_id
""",
    "op3_phrase_decontamination": f"""
WITH d AS (
  SELECT doc_id, list_filter(regexp_split_to_array({_LOWER.format("coalesce(text, '')")}, '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), lambda x: x <> '') AS w FROM documents
), i AS (
  SELECT item_id, list_filter(regexp_split_to_array({_LOWER.format("coalesce(text, '')")}, '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), lambda x: x <> '') AS w FROM benchmark
), iw AS (
  SELECT DISTINCT item_id, least(10, len(w)) AS k, array_to_string(w[p:p + least(10, len(w)) - 1], ' ') AS g
  FROM (SELECT item_id, w, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS p FROM i WHERE len(w) > 0)
), ks AS (SELECT DISTINCT k FROM iw),
dw AS (
  SELECT doc_id, k, p, array_to_string(w[p:p + k - 1], ' ') AS g
  FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS p FROM d, ks WHERE len(w) >= k)
), h AS (SELECT doc_id, item_id, dw.k, p FROM dw JOIN iw ON dw.k = iw.k AND dw.g = iw.g),
hit AS (SELECT doc_id, count(DISTINCT q) AS n_hit FROM (SELECT doc_id, unnest(range(p, p + k)) AS q FROM h) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n_items, string_agg(t, ',' ORDER BY t) AS l FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS t FROM h) GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(l, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN its USING (doc_id)
""",
    "proximity_hits": f"""
WITH d AS (SELECT doc_id, regexp_split_to_array({_LOWER.format("coalesce(text, '')")}, '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
i AS (SELECT item_id, list_filter(regexp_split_to_array({_LOWER.format("coalesce(text, '')")}, '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), lambda x: x <> '') AS w FROM benchmark),
it AS MATERIALIZED (SELECT item_id, w[o + 1] AS term, o FROM (SELECT item_id, w, unnest(range(0, len(w))) AS o FROM i)),
need AS (SELECT item_id, count(DISTINCT term) AS need FROM it GROUP BY item_id),
dt AS MATERIALIZED (SELECT doc_id, w[p + 1] AS term, p FROM (SELECT doc_id, w, unnest(range(0, len(w))) AS p FROM d) WHERE w[p + 1] <> ''),
pairs AS MATERIALIZED (SELECT doc_id, item_id FROM (SELECT DISTINCT doc_id, term FROM dt) a JOIN (SELECT DISTINCT item_id, term FROM it) b USING (term) JOIN need USING (item_id) GROUP BY doc_id, item_id, need HAVING count(*) = need),
m AS MATERIALIZED (SELECT DISTINCT doc_id, item_id, term, p - o AS s FROM pairs JOIN it USING (item_id) JOIN dt USING (doc_id, term)),
x AS (SELECT a.doc_id, a.item_id, a.s FROM (SELECT DISTINCT doc_id, item_id, s FROM m) a JOIN m b ON a.doc_id = b.doc_id AND a.item_id = b.item_id AND b.s BETWEEN a.s AND a.s + 5 JOIN need n ON n.item_id = a.item_id GROUP BY a.doc_id, a.item_id, a.s, n.need HAVING count(DISTINCT b.term) = n.need)
SELECT doc_id, CAST(item_id AS VARCHAR) AS item, min(s) AS near FROM x GROUP BY doc_id, item_id
""",
    "op5_revisit_resolution": f"""
WITH t AS (SELECT page_id AS p, md5(coalesce(html, '')) AS d, strlen(coalesce(html, '')) AS size, regexp_replace(regexp_replace(url, '#[\\s\\S]*$', ''), '^[A-Za-z][A-Za-z0-9+.-]*://', '') AS rest FROM pages),
q AS (SELECT *, list_sort(list_filter(string_split(regexp_extract(rest, '\\?([\\s\\S]*)$', 1), '&'), lambda x: x <> '' AND NOT starts_with(x, 'utm_'))) AS args FROM t),
u AS (
  SELECT p, d, size, regexp_replace(regexp_replace(lower(regexp_extract(rest, '^([^/?]*)', 1)), '^www\\.', ''), ':(80|443)$', '')
    || regexp_replace(regexp_extract(rest, '^[^/?]*([^?]*)', 1), '/+$', '') || CASE WHEN len(args) > 0 THEN '?' || array_to_string(args, '&') ELSE '' END AS url FROM q
), f AS (
  SELECT p * 8 + k AS id, url, 1700000000 + p * 60 + s AS sec, '"' || d || mark || '"' AS etag, 'day ' || (p % 9) AS day, CAST(size AS VARCHAR) AS size
  FROM u, (VALUES {", ".join(f"({k}, {n}, {s}, '{mark}')" for k, n, s, mark in RESPONSES)}) c(k, n, s, mark) WHERE n = 1 OR p % n = 0
), r AS (
  SELECT p * 8 + k AS id, url, 1700000000 + p * 60 + s AS sec,
    CASE WHEN p % 5 = 0 THEN NULL WHEN p % 4 = 0 THEN '"other"' ELSE 'W/"' || d || CASE WHEN p % 6 = 0 THEN '-3' WHEN p % 3 = 0 THEN '-2' ELSE '' END || '"' END AS etag,
    CASE WHEN p % 10 = 5 THEN 'day ' || ((p + CASE WHEN p % 3 = 0 THEN 1 ELSE 0 END) % 9) END AS day
  FROM u, (VALUES {", ".join(f"({k}, {n}, {s})" for k, n, s in REVISITS)}) c(k, n, s) WHERE n = 1 OR p % n = 0
), best AS (
  SELECT r.id AS rid, f.id, f.etag, f.day, f.size FROM r JOIN f ON f.url = r.url AND f.sec <= r.sec
  QUALIFY row_number() OVER (PARTITION BY r.id ORDER BY f.sec DESC, f.id DESC) = 1
), j AS (
  SELECT r.id AS record_id, r.etag AS mine, r.sec, best.*, CASE WHEN best.id IS NULL THEN 'no_response' ELSE
    CASE coalesce(regexp_replace(r.etag, '^W/', '') = regexp_replace(best.etag, '^W/', ''), r.day = best.day) WHEN true THEN 'resolved' WHEN false THEN 'changed' ELSE 'unchecked' END END AS state
  FROM r LEFT JOIN best ON best.rid = r.id
)
SELECT record_id, CASE WHEN state IN ('resolved', 'unchecked') THEN id END AS source_id, state, CASE WHEN state IN ('resolved', 'unchecked') THEN coalesce(mine, etag) ELSE mine END AS etag,
  CAST(sec AS VARCHAR) AS date, CASE WHEN state IN ('resolved', 'unchecked') THEN size ELSE '0' END AS content_length FROM j
""",
    # every window of 400 bytes as a row, by its md5 and its first bytes; texts as hex, two digits a byte
    "op6_suffix_dedup": """
WITH t AS (SELECT doc_id, row_number() OVER (ORDER BY doc_id) AS r, lower(hex(encode(coalesce(text, '')))) AS h FROM documents),
w AS MATERIALIZED (SELECT r, p, md5_number(substr(h, 2 * p + 1, 800)) AS g FROM (SELECT r, h, unnest(range(0, length(h) // 2 - 399)) AS p FROM t WHERE length(h) >= 800)),
many AS MATERIALIZED (SELECT g FROM w GROUP BY g HAVING count(*) > 1),
hit AS MATERIALIZED (SELECT r, p, lag(p) OVER (PARTITION BY r ORDER BY p) AS before FROM w SEMI JOIN many ON w.g = many.g),
run AS (SELECT r, p, sum(CASE WHEN before IS NULL OR p > before + 400 THEN 1 ELSE 0 END) OVER (PARTITION BY r ORDER BY p) AS n FROM hit),
span AS MATERIALIZED (SELECT r, n, min(p) AS a, max(p) + 400 AS b FROM run GROUP BY r, n),
part AS (SELECT s.r, s.n, substr(t.h, CAST(2 * coalesce(lag(s.b) OVER (PARTITION BY s.r ORDER BY s.n), 0) + 1 AS BIGINT), CAST(2 * (s.a - coalesce(lag(s.b) OVER (PARTITION BY s.r ORDER BY s.n), 0)) AS BIGINT)) AS x FROM span s JOIN t ON t.r = s.r),
gone AS (SELECT r, sum(b - a) AS n_removed, count(*) AS n_spans, max(b) AS last FROM span GROUP BY r),
rest AS (SELECT r, string_agg(x, '' ORDER BY n) AS x FROM part GROUP BY r)
SELECT doc_id, CAST(length(h) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, CAST(coalesce(n_spans, 0) AS BIGINT) AS n_spans,
  sha256(unhex(coalesce(x, '') || substr(h, CAST(2 * coalesce(last, 0) + 1 AS BIGINT)))) AS kept_sha256, coalesce(n_removed, 0) > 0 AS changed
FROM t LEFT JOIN gone ON gone.r = t.r LEFT JOIN rest ON rest.r = t.r
""",
    "op7_chat_snapshots": """
WITH o AS (SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn, coalesce(role, ''), coalesce(text, '')) AS k, count(*) OVER (PARTITION BY conv_id) AS n FROM conversations),
lg AS (SELECT conv_id, turn, role, text FROM o UNION ALL SELECT conv_id + 1000000, turn, role, text FROM o WHERE k <= ceil(n / 2.0) UNION ALL SELECT conv_id + 2000000, turn, role, text FROM o WHERE k < n),
c AS (
  SELECT conv_id, count(*) AS n_turns, list(coalesce(role, '') || chr(0) || coalesce(text, '') ORDER BY turn, coalesce(role, ''), coalesce(text, '')) AS t,
    string_agg('<|' || coalesce(role, '') || '|>' || chr(10) || coalesce(text, '') || '<|end|>' || chr(10), '' ORDER BY turn, coalesce(role, ''), coalesce(text, '')) AS chat
  FROM lg GROUP BY conv_id
), inner_ AS (SELECT DISTINCT t[1:k] AS t FROM (SELECT t, unnest(range(1, len(t))) AS k FROM c)),
one AS (SELECT t, min(conv_id) AS conv_id FROM c GROUP BY t)
SELECT conv_id, CAST(n_turns AS BIGINT) AS n_turns, chat FROM c SEMI JOIN one ON c.conv_id = one.conv_id ANTI JOIN inner_ ON c.t = inner_.t
""",
    "url_aliases_made": f"""
WITH RECURSIVE u AS (
  SELECT page_id, url, {_LOWER.format("coalesce(regexp_extract(url, '^[\\s\\S]*?://([^/?#]*)', 1), '')")} AS host,
    coalesce(regexp_extract(url, '^[\\s\\S]*?://[^/?#]*([^?#]*)', 1), '') AS path FROM pages
), r(verdict, h, p) AS (VALUES ('block', 'example.org', '/es/'), ('block', 'example.org', '/en/1'), ('allow', 'com', '/fr/'), ('block', 'com', '/de/')),
m AS (SELECT page_id, max_by(h || p, length(h || p)) AS rule, max_by(verdict, length(h || p)) AS verdict FROM u JOIN r ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, p) GROUP BY page_id),
e AS (SELECT regexp_replace(url, '#.*', '') AS a, 'hop' || CAST(page_id // 5 AS VARCHAR) AS b FROM pages WHERE page_id % 5 IN (0, 2)),
links AS (SELECT DISTINCT a, b FROM e UNION SELECT b, a FROM e), nodes AS (SELECT DISTINCT a AS id FROM links), {_COMPONENTS},
bad AS (SELECT DISTINCT component_id FROM comp JOIN u ON regexp_replace(u.url, '#.*', '') = id JOIN m USING (page_id) WHERE verdict = 'block')
SELECT u.page_id, m.rule, coalesce(m.verdict, CASE WHEN b.component_id IS NOT NULL THEN 'block' END, 'allow') AS verdict
FROM u LEFT JOIN m USING (page_id) LEFT JOIN comp ON regexp_replace(u.url, '#.*', '') = id LEFT JOIN bad b ON b.component_id = comp.component_id
""",
    "near_vectors_made": f"""
WITH RECURSIVE b AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS v FROM embeddings),
v AS MATERIALIZED (SELECT * FROM b UNION ALL SELECT vec_id + 1000000, label, list_transform(list_zip(v, list_reverse(v)), lambda x: x[1] + 0.1 * x[2]) FROM b
  UNION ALL SELECT vec_id + 2000000, label, list_transform(list_zip(v, list_reverse(v)), lambda x: x[1] + 0.2 * x[2]) FROM b
), links AS MATERIALIZED (
  SELECT x.vec_id AS a, y.vec_id AS b FROM v x JOIN v y ON x.label = y.label AND x.vec_id <> y.vec_id WHERE list_cosine_similarity(x.v, y.v) >= 0.98
), nodes AS (SELECT vec_id AS id FROM v), {_COMPONENTS},
k AS (SELECT a, count(*) AS n FROM links GROUP BY a)
SELECT vec_id, CAST(coalesce(n, 0) AS BIGINT) AS n_links, component_id, vec_id = component_id AS kept FROM v JOIN comp ON id = vec_id LEFT JOIN k ON a = vec_id
""",
    # pages holds no redirect and no canonical link, so urls that no rule fits have no aliases there
    "op9_url_rules": f"""
WITH u AS (
  SELECT page_id, {_LOWER.format("coalesce(regexp_extract(url, '^[\\s\\S]*?://([^/?#]*)', 1), '')")} AS host,
    coalesce(regexp_extract(url, '^[\\s\\S]*?://[^/?#]*([^?#]*)', 1), '') AS path FROM pages
), r(verdict, h, p) AS (VALUES ('allow', 'org', '/'), ('block', 'example.org', '/es/'), ('block', 'example.org', '/en/1'), ('allow', 'com', '/fr/'), ('block', 'com', '/de/')),
m AS (SELECT page_id, max_by(h || p, length(h || p)) AS rule, max_by(verdict, length(h || p)) AS verdict FROM u JOIN r ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, p) GROUP BY page_id)
SELECT page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict FROM u LEFT JOIN m USING (page_id)
""",
    "op10_line_dedup": f"""
WITH l AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS p FROM documents
), k AS (SELECT *, trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)) AS core, {_LOWER.format("core")} AS key FROM l),
g AS (SELECT key, max(doc_id) AS last FROM k WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) >= 5),
f AS (SELECT doc_id, p, line, last IS NOT NULL AND last <> doc_id AS gone FROM k LEFT JOIN g USING (key))
SELECT doc_id, count(*) AS n_lines, CAST(count(*) FILTER (gone) AS BIGINT) AS n_dropped, sha256(coalesce(string_agg(line, chr(10) ORDER BY p) FILTER (NOT gone), '')) AS kept_sha256
FROM f GROUP BY doc_id
""",
}
# No SQL: op4 (the library's encoder) and op8 (a trained model); brute-force and round-trip tests stand in.
