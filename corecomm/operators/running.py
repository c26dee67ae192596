"""Running sums over a whole table without moving it to one task.

Rows are numbered by a range shuffle, dealt into blocks of ``FAN ** 4`` rows and added up a tree of ``FAN`` children a node: a
prefix is the whole nodes of the highest level first, then those of the next, down to single rows. Sums of doubles depend on
the order in which they are added; this one errs less than adding row after row, and it is the order in which DuckDB
(2.0) adds an ordered window, so that limits which fall on a value exactly fall alike there.
"""

from __future__ import annotations

from itertools import accumulate

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from corecomm.plans.scratch import materialise

FAN = 16
BLOCK = FAN**4


def numbered(df: DataFrame, key: str, name: str = "pos") -> DataFrame:
    """``df``, written in order of ``key`` (nulls last), with its row numbers from 0."""
    order = F.col(key).asc_nulls_last()
    placed = df.repartitionByRange(order).sortWithinPartitions(order).withColumns({"__part": F.spark_partition_id(), "__at": F.monotonically_increasing_id()})
    placed = materialise(placed.withColumn("__at", F.col("__at").bitwiseAND((1 << 33) - 1)), "numbered")
    held = sorted(map(tuple, placed.groupBy("__part").agg(F.count("*")).collect()))  # one row a partition
    starts = dict(zip((p for p, _ in held), accumulate((n for _, n in held), initial=0)))
    at = F.create_map(*(F.lit(x) for pair in starts.items() for x in pair))[F.col("__part")] if starts else F.lit(0)
    return placed.withColumn(name, at.cast("bigint") + F.col("__at")).drop("__part", "__at")


def _levels(values: np.ndarray) -> list[np.ndarray]:
    """Sums of whole nodes from single values (padded to ``BLOCK``) up to the block, each node's children added one after the other."""
    out = [np.zeros(BLOCK)]
    out[0][: len(values)] = values
    while len(out[-1]) > 1:
        out.append(np.add.accumulate(out[-1].reshape(-1, FAN), axis=1)[:, -1])
    return out


def _within(values: np.ndarray, base: float) -> np.ndarray:
    """The prefix up to and with each value of a block, all but the block's last one; ``base`` is what stands before the block."""
    upto = np.array([base])
    for nodes in reversed(_levels(values)[:-1]):  # children's prefixes, from the block down to single rows
        upto = np.add.accumulate(np.concatenate((upto[:, None], nodes.reshape(-1, FAN)), axis=1), axis=1)[:, :-1].ravel()
    return upto


def _bases(sums: list[float]) -> list[float]:
    """What stands before each block, and before the one after the last: whole nodes of the blocks' own tree, the highest level first."""
    tree = [sums]
    while len(tree[-1]) > FAN:
        last = tree[-1]
        tree.append([list(accumulate(last[i : i + FAN]))[-1] for i in range(0, len(last), FAN)])
    out = []
    for end in range(len(sums) + 1):
        total = 0.0
        for level in range(len(tree) - 1, -1, -1):
            to = end // FAN**level
            for i in range(to // FAN * FAN if level < len(tree) - 1 else 0, to):
                total += tree[level][i]
        out.append(total)
    return out


def running_sum(df: DataFrame, key: str, value: str, name: str = "hi") -> DataFrame:
    """``df`` with the sum of ``value`` (as doubles) over the rows up to and with its own ``key``; rows of an equal key share it, null values add nothing."""
    rows = numbered(df, key, "__pos").withColumn("__block", F.floor(F.col("__pos") / BLOCK).cast("bigint"))
    cells = rows.select("__block", "__pos", F.coalesce(F.col(value).cast("double"), F.lit(0.0)).alias("v"))

    def whole(frame: pd.DataFrame) -> pd.DataFrame:
        v = frame.sort_values("__pos")["v"].to_numpy()
        return pd.DataFrame({"__block": frame["__block"].iloc[:1], "s": [_levels(v)[-1][0]]})

    sums = [r[1] for r in sorted(map(tuple, cells.groupBy("__block").applyInPandas(whole, "__block long, s double").collect()))]
    base = _bases(sums)  # one number a block of 65,536 rows

    def prefix(frame: pd.DataFrame) -> pd.DataFrame:
        frame, block = frame.sort_values("__pos"), int(frame["__block"].iloc[0])
        v = frame["v"].to_numpy()
        upto = np.append(_within(v, base[block]), base[block + 1])[1 : len(v) + 1]
        return pd.DataFrame({"__pos": frame["__pos"], "__sum": upto})

    made = rows.join(cells.groupBy("__block").applyInPandas(prefix, "__pos long, __sum double"), "__pos")
    return made.withColumn(name, F.max_by("__sum", "__pos").over(Window.partitionBy(key))).drop("__pos", "__block", "__sum")
