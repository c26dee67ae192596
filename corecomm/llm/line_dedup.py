"""Line dedup: lines that many documents share stay in one document only.

Every text is split at line feeds; a line's key is the line stripped of ASCII white space at both
ends with A-Z lower-cased. Keys are hashed to 128 bits and exploded once a document, counted with
map-side combining, and the keys over the threshold are joined back to the documents that hold
them, by broadcast while they are few. Documents are then rebuilt from their remaining lines in the order of position.

Defined results: a null text counts as one empty line and stays null; an empty text is one empty
line. Each row counts as one document, so repeated rows count again. A null id ranks below every
other id. An empty table gives an empty table. Output columns that clash with input columns replace them.
"""

from __future__ import annotations

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corecomm.llm.batches import small_batches, text_udf
from corecomm.plans.scratch import is_small, materialise

SPACE = " \t\n\x0b\x0c\r"
#: Most shared keys that are broadcast (under 100 MB).
BROADCAST_KEYS = 1_000_000


def line_key(line: str, min_chars: int) -> bytes | None:
    """The 128-bit key of a line, or None if its normalised form is shorter than ``min_chars``."""
    core = line.strip(SPACE)
    return xxhash.xxh3_128_digest(core.encode("utf-8", "surrogatepass").lower()) if len(core) >= min_chars else None


def _keys_udf(min_chars: int):
    @text_udf("array<binary>")
    def keys(texts: pa.Array) -> pa.Array:
        out = []
        for t in texts:
            t = t.as_py() or ""
            found = {line_key(x, min_chars) for x in t.split("\n")} if len(t) >= min_chars else set()
            out.append(sorted(k for k in found if k is not None))
        return pa.array(out, pa.list_(pa.binary()))

    return keys


def _rebuild_udf(min_chars: int):
    @text_udf("text string, n_lines long, n_dropped long")
    def rebuild(texts: pa.Array, gone: pa.Array) -> pa.Array:
        kept, lines, dropped = [], [], []
        for t, g in zip(texts, gone):
            t, g = t.as_py(), g.as_py()
            rows = (t or "").split("\n")
            lines.append(len(rows))
            if g:
                g = set(g)
                left = [x for x in rows if line_key(x, min_chars) not in g]
                dropped.append(len(rows) - len(left))
                kept.append("\n".join(left))
            else:
                dropped.append(0)
                kept.append(t)
        return pa.StructArray.from_arrays(
            [pa.array(kept, pa.string()), pa.array(lines, pa.int64()), pa.array(dropped, pa.int64())], ["text", "n_lines", "n_dropped"]
        )

    return rebuild


def shared_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """(id, key) of the lines to drop: keys in at least ``min_docs`` rows, in all but the largest id."""
    small_batches(docs.sparkSession)
    held = docs.select(F.col(id_col).alias("id"), _keys_udf(min_chars)(F.col(text_col)).alias("keys")).select("id", F.explode("keys").alias("key"))
    shared = materialise(held.groupBy("key").agg(F.count("*").alias("n"), F.max("id").alias("last")).where(F.col("n") >= min_docs).select("key", "last"), "shared-lines")
    shared = F.broadcast(shared) if is_small(shared, BROADCAST_KEYS) else shared  # a very common line is then no key of a shuffle
    return held.join(shared, "key").where(F.col("last").isNotNull() & ~F.col("id").eqNullSafe(F.col("last"))).select("id", "key")


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """``docs`` with the text rebuilt from the lines that stay, plus ``n_lines`` (before) and ``n_dropped``."""
    gone = shared_lines(docs, id_col, text_col, min_chars, min_docs).groupBy(F.col("id").alias("__cc_id")).agg(F.collect_set("key").alias("__cc_gone"))
    both = docs.join(gone, docs[id_col].eqNullSafe(gone["__cc_id"]), "left")
    done = both.withColumn("__cc_new", _rebuild_udf(min_chars)(F.col(text_col), F.col("__cc_gone")))
    keep = [F.col(c) if c != text_col else F.col("__cc_new.text").alias(text_col) for c in docs.columns if c not in ("n_lines", "n_dropped")]
    return done.select(*keep, "__cc_new.n_lines", "__cc_new.n_dropped")
