"""Chat formatting with collapse of cumulative snapshots, in DataFrame operations only.

Logs often hold every state of a conversation, each a prefix of the next. A rolling hash over the
numbered turns (the exclusive-or of their position-dependent hashes, 128 bits) names each prefix of each conversation in
one running window; a conversation whose whole hash is a proper prefix of a longer one is dropped by an
anti-join, and of equal ones the smallest id stays. Only the maximal conversations are then gathered and rendered to one text each.

Defined results: turns are ordered by number, then role, then text, so ties do not matter; null
roles and texts count as empty. A row with a null conversation id is a conversation of one turn; a null turn
number comes first. Repeated rows are turns of their own. An empty table gives an empty table.
Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from corecomm.plans.scratch import materialise


def _rows(turns: DataFrame, conv_col: str, turn_col: str, role_col: str, text_col: str) -> DataFrame:
    return turns.select(F.col(conv_col).alias("conv"), F.col(turn_col).alias("t"), F.coalesce(F.col(role_col), F.lit("")).alias("role"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def prefix_hashes(rows: DataFrame) -> DataFrame:
    """(conv, k, a, b, whole): the rolling hash of the first ``k`` turns of each conversation; ``whole`` marks its last turn. Rows (conv, t, role, text)."""
    order = Window.partitionBy("conv").orderBy("t", "role", "text")
    upto = order.rowsBetween(Window.unboundedPreceding, 0)
    numbered = rows.select("conv", "t", "role", "text", F.row_number().over(order).alias("k"))
    hashed = numbered.withColumns({"x": F.xxhash64("k", "role", F.lit(0), "text"), "y": F.xxhash64(F.lit(1), "k", "role", F.lit(0), "text")})
    return hashed.select("conv", "k", F.bit_xor("x").over(upto).alias("a"), F.bit_xor("y").over(upto).alias("b"), F.lead("k").over(order).isNull().alias("whole"))


def collapse_snapshots(turns: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """(conv, turns): the maximal conversations, one of each, as arrays of (role, text) in order."""
    rows = _rows(turns, conv_col, turn_col, role_col, text_col)
    own, lone = rows.where("conv is not null"), rows.where("conv is null")
    prefixes = materialise(prefix_hashes(own), "prefixes")
    one_turn = lone.select("conv", F.lit(1).alias("k"), F.xxhash64(F.lit(1), "role", F.lit(0), "text").alias("a"), F.xxhash64(F.lit(1), F.lit(1), "role", F.lit(0), "text").alias("b"))
    inner = prefixes.where("not whole").select("k", "a", "b").distinct()
    chosen = prefixes.where("whole").select("conv", "k", "a", "b").unionByName(one_turn).groupBy("k", "a", "b").agg(F.min("conv").alias("conv")).join(inner, ["k", "a", "b"], "left_anti")
    chosen = materialise(chosen, "maximal")
    turn = F.struct(F.col("t"), F.col("role"), F.col("text"))
    plain = lambda rs: F.transform(rs, lambda r: F.struct(r["role"].alias("role"), r["text"].alias("text")))
    kept = own.join(chosen.where("conv is not null").select("conv"), "conv", "left_semi").groupBy("conv").agg(plain(F.array_sort(F.collect_list(turn))).alias("turns"))
    named = lone.withColumns({"a": F.xxhash64(F.lit(1), "role", F.lit(0), "text"), "b": F.xxhash64(F.lit(1), F.lit(1), "role", F.lit(0), "text")})
    single = named.join(chosen.where("conv is null").select("a", "b"), ["a", "b"], "left_semi").groupBy("a", "b").agg(F.first("conv").alias("conv"), F.min(F.struct("role", "text")).alias("r"))
    return kept.unionByName(single.select("conv", F.array("r").alias("turns")))


def render(convs: DataFrame, open_mark: str = "<|", close_mark: str = "|>", end_mark: str = "<|end|>") -> DataFrame:
    """(conv, n_turns, chat): each conversation as one text."""
    line = lambda t: F.concat(F.lit(open_mark), t["role"], F.lit(close_mark + "\n"), t["text"], F.lit(end_mark + "\n"))
    return convs.select("conv", F.size("turns").cast("long").alias("n_turns"), F.array_join(F.transform("turns", line), "").alias("chat"))
