"""Reading tables and edge lists, saving and loading fitted models."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from corecomm.plans.plsa import Model


def load_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A table's Parquet files; only ``columns`` if given, which the scan then reads alone."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", sep: str = "\t", key: str = "bigint", weighted: bool = True, comment: str = "#") -> DataFrame:
    """(src, dst, w) from an edge list: csv (any separator), json, orc or parquet with a declared schema; w defaults to 1.

    Rows that do not fit the schema are dropped by the text readers; self-edges stay.
    """
    schema = f"src {key}, dst {key}" + (", w double" if weighted else "")
    reader = spark.read.schema(schema)
    if fmt == "csv":
        reader = reader.option("sep", sep).option("comment", comment).option("mode", "DROPMALFORMED")
    df = reader.format(fmt).load(path)
    return df.select("src", "dst", F.coalesce("w", F.lit(1.0)).alias("w") if weighted else F.lit(1.0).alias("w"))


def save_model(model: Model, path: str) -> None:
    """Parquet tables for the parameters, and the trace and size as JSON lines."""
    for name in ("theta", "phi", "psi", "pa"):
        getattr(model, name).write.mode("overwrite").parquet(f"{path}/{name}")
    spark = model.theta.sparkSession
    spark.createDataFrame([(json.dumps({"t": model.t, "trace": model.trace}),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")


def load_model(spark: SparkSession, path: str) -> Model:
    meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
    return Model(meta["t"], *(spark.read.parquet(f"{path}/{name}") for name in ("theta", "phi", "psi", "pa")), meta["trace"])


def export_assignment(assignment: DataFrame, path: str, fmt: str = "csv") -> None:
    writer = assignment.write.mode("overwrite")
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(path)
