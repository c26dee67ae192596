"""Benchmark decontamination with a positional inverted index, in DataFrame operations only.

Test items are word sequences. Their terms' frequencies are counted over the whole corpus; in every
window of an item the rarest terms become its anchors. Only the anchors' postings (text, position)
are made: shifted by the term's offset in the item, postings of one alignment meet at one key, and
an alignment at which the anchors of some window all meet is a candidate. Candidates
are then compared word for word, which gives exact phrases; ``proximity_matches`` intersects the
same postings with a tolerance in position instead.

Postings are keyed by a 128-bit hash of the text, so copies share theirs. Item tables are broadcast
only after their size is checked.

Defined results: words are maximal runs of ASCII letters, digits and non-ASCII characters, A-Z
lower-cased. An item with fewer words than a window is one window; one without words matches
nothing. Null texts have no words. Every item row counts by its own words, and each id is listed once however many
rows share it; windows of items without an id are hits, but are not listed. Repeated rows each get a result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corecomm.plans.scratch import is_small, materialise

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
BETWEEN = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
WITHIN = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
#: Most rows of a side that may be broadcast (item words, candidate texts).
BROADCAST_ROWS = 1_000_000


def parts(text: Column) -> Column:
    """The words of a text, A-Z lower-cased, with an empty string before or after them where the text starts or ends with a separator."""
    plain = F.length(text) == F.octet_length(text)
    return F.split(F.when(plain, F.lower(text)).otherwise(F.translate(text, UPPER, LOWER)), BETWEEN)


def words(text: Column) -> Column:
    """Array of the words of a text, A-Z lower-cased; empty for null."""
    return F.filter(F.coalesce(parts(text), F.array().cast("array<string>")), lambda w: w != "")


def _hashed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    t = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col).alias("id"), t.alias("text"), F.xxhash64(t).alias("h1"), F.xxhash64(F.lit(1), t).alias("h2"))


def item_words(items: DataFrame, item_col: str, text_col: str) -> DataFrame:
    """(item, names, words): the distinct word sequences of items, numbered, with the ids as strings of the rows that have them; rows without an id name nothing."""
    rows = items.select(F.col(item_col).cast("string").alias("name"), words(F.col(text_col)).alias("words")).where(F.size("words") > 0)
    numbered = rows.groupBy("words").agg(F.collect_set("name").alias("names")).select(F.monotonically_increasing_id().alias("item"), "names", "words")
    return materialise(numbered, "items")


def _maybe_broadcast(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    return F.broadcast(df) if is_small(df, rows) else df


def _postings(docs: DataFrame) -> DataFrame:
    """(h1, h2, pos, term) of every word of every text; positions count ``parts``."""
    return docs.select("h1", "h2", F.posexplode(parts(F.col("text"))).alias("pos", "term"))


def _anchors(known: DataFrame, counts: DataFrame, window: int, each: int) -> DataFrame:
    """(item, term, offset): for every window the ``each`` rarest of its terms, by distinct position."""
    terms = known.select("item", F.size("words").alias("len"), F.posexplode("words").alias("offset", "term")).join(_maybe_broadcast(counts), "term")
    k = F.least(F.lit(window), F.col("len"))
    starts = F.sequence(F.greatest(F.lit(0), F.col("offset") - k + 1), F.least(F.col("offset"), F.col("len") - k))
    inside = terms.select("item", "term", "offset", "df", F.explode(starts).alias("start"))
    rarest = inside.groupBy("item", "start").agg(F.slice(F.array_sort(F.collect_list(F.struct("df", "offset", "term"))), 1, each).alias("a"))
    return rarest.select("item", "start", F.explode("a").alias("x")).select("item", "start", F.col("x.term").alias("term"), F.col("x.offset").alias("offset"))


def phrase_hits(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = 10) -> DataFrame:
    """(h1, h2, names, k, starts): positions among a text's ``parts`` at which a whole window of an item begins, its length ``k`` and the item's ids.

    A text is named by the two hashes of ``_hashed``; each text is listed once for each word sequence of ``item_words``.
    """
    base = _hashed(docs, id_col, text_col)
    known = item_words(items, item_col, item_text_col)
    vocabulary = known.select(F.explode("words").alias("term")).distinct()
    seen = _postings(base).join(_maybe_broadcast(vocabulary), "term", "left_semi").groupBy("term").agg(F.count("*").alias("df"))
    counts = materialise(seen, "counts")
    anchors = materialise(_anchors(known, counts, window, 2), "anchors")
    wanted = anchors.select("item", "term", "offset").distinct()
    met = _postings(base).join(_maybe_broadcast(wanted), "term").groupBy("h1", "h2", "item", (F.col("pos") - F.col("offset")).alias("shift")).agg(F.collect_set("offset").alias("at"))
    pairs = anchors.groupBy("item", "start").agg(F.collect_set("offset").alias("o")).groupBy("item").agg(F.collect_set("o").alias("needs"))
    aligned = met.join(_maybe_broadcast(pairs), "item").where(F.exists("needs", lambda o: F.size(F.array_except(o, F.col("at"))) == 0))
    shifts = materialise(aligned.groupBy("h1", "h2", "item").agg(F.collect_set("shift").alias("shifts")), "aligned")
    some = shifts.select("h1", "h2").distinct()
    texts = base.select("h1", "h2", "text").join(_maybe_broadcast(some), ["h1", "h2"], "left_semi").groupBy("h1", "h2").agg(F.first("text").alias("text"))
    both = texts.select("h1", "h2", parts(F.col("text")).alias("own")).join(shifts, ["h1", "h2"]).join(_maybe_broadcast(known), "item")
    k = F.least(F.lit(window), F.size("words"))
    def begins(shift: Column) -> Column:
        first = F.greatest(F.lit(0), -shift)
        last = F.least(F.size("words"), F.size("own") - shift) - k
        at = F.when(last >= first, F.sequence(first, last)).otherwise(F.array().cast("array<int>"))
        return F.transform(F.filter(at, lambda i: F.slice("words", i + 1, k) == F.slice("own", i + shift + 1, k)), lambda i: i + shift)
    found = both.select("h1", "h2", "names", k.alias("k"), F.array_distinct(F.flatten(F.transform("shifts", begins))).alias("starts"))
    return found.where(F.size("starts") > 0)


def contamination(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = 10) -> DataFrame:
    """(id_col, h1, h2, n_words, n_hit, items): for every row its words, the words inside matches, and the matching items as sorted strings."""
    hits = phrase_hits(docs, items, id_col, text_col, item_col, item_text_col, window)
    spans = hits.select("h1", "h2", "names", F.transform("starts", lambda s: F.sequence(s, s + F.col("k") - 1)).alias("p"))
    per_text = spans.groupBy("h1", "h2").agg(F.size(F.array_distinct(F.flatten(F.flatten(F.collect_list("p"))))).cast("long").alias("n_hit"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("names")))).alias("items"))
    base = _hashed(docs, id_col, text_col).select("id", "h1", "h2", F.regexp_count("text", F.lit(WITHIN)).cast("long").alias("n_words"))
    return base.join(per_text, ["h1", "h2"], "left").select(
        F.col("id").alias(id_col), "h1", "h2", "n_words", F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"), F.coalesce("items", F.array().cast("array<string>")).alias("items")
    )


def without_contaminated(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = 10) -> DataFrame:
    """The rows of ``docs`` whose text holds no window of any item."""
    hits = phrase_hits(docs, items, id_col, text_col, item_col, item_text_col, window).select(F.col("h1").alias("__cc_h1"), F.col("h2").alias("__cc_h2")).distinct()
    t = F.coalesce(F.col(text_col), F.lit(""))
    return docs.withColumns({"__cc_h1": F.xxhash64(t), "__cc_h2": F.xxhash64(F.lit(1), t)}).join(hits, ["__cc_h1", "__cc_h2"], "left_anti").select(*docs.columns)


def proximity_matches(docs: DataFrame, items: DataFrame, slack: int = 5, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """(h1, h2, item, near): texts in which every distinct term of an item occurs within ``slack`` words of one alignment; ``item`` is its id as a string, or null.

    Only the postings of each item's rarest term are made. An alignment (position minus offset) of that term then decides about the
    alignments up to ``slack`` to either side, where the other terms are looked up in the text; ``near`` is the
    first alignment from which all terms follow within ``slack``.
    """
    base = _hashed(docs, id_col, text_col)
    known = item_words(items, item_col, item_text_col)
    vocabulary = known.select(F.explode("words").alias("term")).distinct()
    counts = materialise(_postings(base).join(_maybe_broadcast(vocabulary), "term", "left_semi").groupBy("term").agg(F.count("*").alias("df")), "counts")
    terms = known.select("item", F.posexplode("words").alias("offset", "term")).join(_maybe_broadcast(counts), "term", "left")  # a term that no text holds is the rarest
    rarest = terms.groupBy("item").agg(F.min(F.struct(F.coalesce("df", F.lit(0)).alias("df"), "term")).alias("r")).select("item", F.col("r.term").alias("term"))
    wanted = terms.join(_maybe_broadcast(rarest), ["item", "term"], "left_semi").select("item", "term", "offset")
    met = _postings(base).join(_maybe_broadcast(wanted), "term").groupBy("h1", "h2", "item").agg(F.collect_set(F.col("pos") - F.col("offset")).alias("shifts"))
    met = materialise(met, "met")
    some = met.select("h1", "h2").distinct()
    texts = base.select("h1", "h2", "text").join(_maybe_broadcast(some), ["h1", "h2"], "left_semi").groupBy("h1", "h2").agg(F.first("text").alias("text"))
    both = texts.select("h1", "h2", parts(F.col("text")).alias("own")).join(met, ["h1", "h2"]).join(_maybe_broadcast(known), "item")

    def at(shift: Column) -> Column:
        """(shift, term) of the item's terms that stand at one alignment."""
        held = F.transform("words", lambda w, o: F.when(F.try_element_at("own", F.when(shift + o >= 0, shift + o + 1).otherwise(F.size("own") + 1).cast("int")) == w, F.struct(shift.alias("shift"), w.alias("term"))))
        return F.filter(held, lambda x: x.isNotNull())

    around = F.array_distinct(F.flatten(F.transform("shifts", lambda s: F.sequence(s - slack, s + slack))))
    placed = both.select("h1", "h2", "names", F.size(F.array_distinct("words")).alias("need"), F.array_distinct(F.flatten(F.transform(around, at))).alias("m"))
    inside = lambda x: F.filter("m", lambda y: (y["shift"] >= x["shift"]) & (y["shift"] <= x["shift"] + slack))
    starts = F.filter("m", lambda x: F.size(F.array_distinct(F.transform(inside(x), lambda y: y["term"]))) == F.col("need"))
    full = placed.withColumn("first", F.array_min(F.transform(starts, lambda x: x["shift"]))).where("first is not null")
    return full.select("h1", "h2", F.explode_outer("names").alias("item"), "first").groupBy("h1", "h2", "item").agg(F.min("first").alias("near"))
