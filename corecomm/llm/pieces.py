"""SentencePiece encoding and decoding through a table of distinct marked words.

In a vocabulary where no piece holds a white-space marker after another character, no merge can
cross the start of a marker run or a line feed that is not in the vocabulary. A text therefore falls
apart into marked words that can be segmented alone. Each worker keeps a table from marked word to
packed ids, segments every word that it has not met once, and joins ids back by position. The table
is emptied when it reaches ``TABLE_WORDS``, so memory stays bounded whatever the input. Whether
the vocabulary allows this is checked when the model is loaded; if not, whole texts are encoded.

Defined results: a null text is encoded like an empty one. Rows are independent, so ties, repeated
rows and extra columns have no effect; output columns replace input columns of the same name.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corecomm.llm.batches import small_batches, text_udf

MARK = "▁"
TABLE_WORDS = 250_000
LONG_WORD = 64
#: Characters of texts that are taken together when the table is extended.
GROUP_CHARS = 1 << 18


class Segmenter:
    """Encoder and decoder of one model file; ids come packed as little-endian unsigned 32-bit integers."""

    def __init__(self, model_file: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=model_file)
        pieces = [self.model.id_to_piece(i) for i in range(self.model.get_piece_size())]
        normal = [p for i, p in enumerate(pieces) if not (self.model.is_control(i) or self.model.is_byte(i) or self.model.is_unknown(i))]
        plain = self.model.encode("  a b ", out_type=str)
        feed = self.model.encode("a\na")
        self.separable = len(feed) == 3 and "".join(plain) == MARK * 3 + "a" + MARK + "b" + MARK and not any(re.search(f"[^{MARK}]{MARK}|\n", p) for p in normal)
        self.feed = feed[1]
        self.split = re.compile(f"[ {MARK}]+[^ {MARK}\n]*|\n|[^ {MARK}\n]+").findall
        self.table: dict[str, bytes] = {}
        self.begin, self.end = (np.array([i], "<u4").tobytes() for i in (self.model.bos_id(), self.model.eos_id()))

    def _learn(self, words: list[str]) -> Iterator[tuple[str, bytes]]:
        """Packed ids of each word: many words, a line feed before each, are segmented in one call and parted at the feeds."""
        for at in range(0, len(words), 2048):
            some = words[at : at + 2048]
            ids = np.array(self.model.encode("\n" + "\n".join(some)), "<u4")
            cut = np.flatnonzero(ids == self.feed) * 4
            raw, ends = ids.tobytes(), [*cut[1:].tolist(), 4 * len(ids)]
            yield from ((w, raw[a + 4 : b]) for w, a, b in zip(some, cut.tolist(), ends))

    def encode_all(self, texts: list[str]) -> list[bytes]:
        """Ids of whole texts, begin and end included."""
        if not self.separable:
            return [self.begin + np.array(self.model.encode(t), "<u4").tobytes() + self.end for t in texts]
        out: list[bytes] = []
        for group in _groups(texts):
            words = [self.split(MARK + t) if t else [] for t in group]
            fresh = set().union(*words) - self.table.keys()
            if len(self.table) + len(fresh) > TABLE_WORDS:
                self.table.clear()
                fresh = set().union(*words)
            fresh.discard("\n")
            self.table["\n"] = np.array([self.feed], "<u4").tobytes()
            self.table.update(self._learn(list(fresh)))
            get = self.table.__getitem__
            out += [self.begin + b"".join(map(get, w)) + self.end for w in words]
            for w in fresh:
                if len(w) > LONG_WORD:
                    del self.table[w]
        return out

    def encode(self, text: str) -> bytes:
        return self.encode_all([text])[0]

    def decode(self, packed: bytes) -> str:
        return self.model.decode(np.frombuffer(packed, "<u4").tolist())


def _groups(texts: list[str]) -> Iterator[list[str]]:
    """Runs of texts of about ``GROUP_CHARS`` characters."""
    group, size = [], 0
    for t in texts:
        group.append(t)
        size += len(t)
        if size >= GROUP_CHARS:
            yield group
            group, size = [], 0
    if group:
        yield group


@cache
def segmenter(model_file: str) -> Segmenter:
    return Segmenter(model_file)


def encode_texts(docs: DataFrame, model_file: str, text_col: str = "text", out: str = "ids", packed: bool = False) -> DataFrame:
    """``docs`` with a column of ids, begin and end included: ``array<int>``, or packed as binary."""

    small_batches(docs.sparkSession)

    @text_udf("binary" if packed else "array<int>")
    def encode(texts: pa.Array) -> pa.Array:
        s = segmenter(model_file)
        made = s.encode_all([t or "" for t in texts.to_pylist()])
        return pa.array(made, pa.binary()) if packed else pa.array([np.frombuffer(x, "<i4") for x in made], pa.list_(pa.int32()))

    return docs.withColumn(out, encode(F.col(text_col)))


def decode_ids(docs: DataFrame, model_file: str, ids_col: str = "ids", out: str = "decoded") -> DataFrame:
    """``docs`` with the text that the model's decoder gives for ``ids_col`` (``array<int>`` or packed binary; null: empty)."""
    packed = dict(docs.dtypes)[ids_col] == "binary"

    @text_udf("string")
    def decode(ids: pa.Array) -> pa.Array:
        s = segmenter(model_file)
        return pa.array([s.decode(x.as_py() or b"") if packed else s.model.decode(x.as_py() or []) for x in ids], pa.string())

    return docs.withColumn(out, decode(F.col(ids_col)))


def encode_decode(docs: DataFrame, model_file: str, text_col: str = "text") -> DataFrame:
    """``docs`` with ``ids`` (packed) and ``decoded``, made in one pass over each batch."""

    @text_udf("ids binary, decoded string")
    def both(texts: pa.Array) -> pa.Array:
        s = segmenter(model_file)
        made = s.encode_all([t or "" for t in texts.to_pylist()])
        return pa.StructArray.from_arrays([pa.array(made, pa.binary()), pa.array([s.decode(x) for x in made], pa.string())], ["ids", "decoded"])

    small_batches(docs.sparkSession)
    rest = [c for c in docs.columns if c not in ("ids", "decoded")]
    return docs.withColumn("__cc_both", both(F.col(text_col))).select(*rest, "__cc_both.ids", "__cc_both.decoded")
