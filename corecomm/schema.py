"""Canonical frames. Keys (``actor``, ``doc``) may be of any orderable type; the others are declared here."""

from __future__ import annotations

from pyspark.sql import DataFrame

#: name -> {column: simple type, or None where any key type will do}
FRAMES: dict[str, dict[str, str | None]] = {
    "member": {"grp": None, "actor": None},
    "edges": {"src": None, "dst": None, "w": "double", "kind": "string"},
    "core": {"actor": None, "score": "bigint"},
    "core_map": {"actor": None, "idx": "int"},
    "assoc": {"doc": None, "actor": None, "n": "double"},
    "assignment": {"actor": None, "community": "int", "confidence": "double"},
    "truth": {"actor": None, "grp": None},
}


def assert_schema(df: DataFrame, frame: str) -> DataFrame:
    """``df`` itself, or an error that names what is missing or of another type."""
    have = dict(df.dtypes)
    wrong = [f"{c} {t or ''}".strip() for c, t in FRAMES[frame].items() if c not in have or t and have[c] != t]
    if wrong:
        raise ValueError(f"{frame} needs {', '.join(wrong)}; it has {df.dtypes}")
    return df
