"""Column expressions that the methods share; all of them run inside generated code."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def zcols(t: int, prefix: str = "z") -> list[str]:
    return [f"{prefix}{i}" for i in range(t)]


def total(cols: Sequence[Column | str]) -> Column:
    return reduce(lambda a, b: a + b, [F.col(c) if isinstance(c, str) else c for c in cols])


def tokens(text: Column | str) -> Column:
    """Array of the lower-case letter runs of a text; empty for null."""
    text = F.col(text) if isinstance(text, str) else text
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"\P{L}+"), lambda w: w != "")


def hash_unit(role: str, key: Column | str, z: int, seed: int | Column) -> Column:
    """A value in (0, 1] in steps of a thousandth, from the md5 of role, key, community and seed."""
    seed = seed.cast("string") if isinstance(seed, Column) else F.lit(str(seed))
    digest = F.md5(F.concat_ws("|", F.lit(role), F.col(key) if isinstance(key, str) else key, F.lit(str(z)), seed).cast("binary"))
    return (1 + F.conv(F.substring(digest, 1, 8), 16, 10).cast("bigint") % 1000) / F.lit(1000.0)


def share(x: Column, of: Column) -> Column:
    """x / of, or 0 where ``of`` is 0 or null."""
    return F.coalesce(x / F.when(of != 0, of), F.lit(0.0))


def argmax(cols: Sequence[str]) -> Column:
    """Index of the largest column; the lowest index of equal ones."""
    best = F.greatest(*cols) if len(cols) > 1 else F.col(cols[0])
    pick = F.lit(None).cast("int")
    for i in reversed(range(len(cols))):
        pick = F.when(F.col(cols[i]) == best, F.lit(i)).otherwise(pick)
    return pick
