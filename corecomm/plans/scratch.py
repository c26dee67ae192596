"""Tables that cut lineage, written to a folder that every executor can read.

``materialise`` writes a frame as Parquet under the folder named by ``spark.checkpoint.dir`` and
reads it back, so a lost executor costs a re-read and never a recomputation of the whole history.
Unlike a block kept on one executor, such a table survives the loss of any of them. Tables written
inside a ``scope`` are deleted at its end, but for those handed to ``kept``.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Largest size, by the rows' own lengths, of a side that is broadcast.
BROADCAST_BYTES = 256 << 20
#: Rows that are worth a bucket of their own.
BUCKET_ROWS = 20_000

_fallback: list[str] = []
_scopes: list[list[DataFrame]] = []


def shared_folder(spark: SparkSession) -> str:
    """The cluster's shared scratch folder; a local session without one (tests) gets a temporary folder, a cluster an error."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    if not _fallback:
        local = tempfile.mkdtemp(prefix="corecomm-")
        _fallback.append(f"file://{local}")
        atexit.register(shutil.rmtree, local, True)
    return _fallback[0]


def new_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_folder(spark)}/corecomm-{spark.sparkContext.applicationId}/{tag}-{uuid.uuid4().hex}"


#: Setting that deletes the shuffle files of an execution at its end.
SHUFFLE_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def materialise(df: DataFrame, tag: str = "step", sweep: bool = False) -> DataFrame:
    """Write ``df`` to the shared folder and return a frame that reads it; ``sweep``, for large ones that are not used again, deletes at once what ``df`` shuffled."""
    spark = df.sparkSession
    path = new_path(spark, tag)
    was = spark.conf.get(SHUFFLE_CLEANUP)
    spark.conf.set(SHUFFLE_CLEANUP, str(sweep or was == "true").lower())
    try:
        df.write.parquet(path, compression="zstd" if sweep else None)
    finally:
        spark.conf.set(SHUFFLE_CLEANUP, was)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    if _scopes:
        _scopes[-1].append(out)
    return out


def materialise_by(df: DataFrame, key: str, tag: str = "laid", buckets: int | None = None, placed: bool = False) -> DataFrame:
    """Like ``materialise``, laid out in buckets of ``key``: joins and sums on it then need no shuffle of this table.

    There are as many buckets as shuffle partitions, but no more than one for ``BUCKET_ROWS`` rows, so ``df`` should be cheap to count.
    ``placed`` says that ``df`` already lies in so many parts by ``key``.
    """
    spark = df.sparkSession
    path, n = new_path(spark, tag), buckets or max(1, min(int(spark.conf.get("spark.sql.shuffle.partitions")), df.count() // BUCKET_ROWS))
    name = f"cc_{uuid.uuid4().hex}"
    (df if placed else df.repartition(n, key)).write.bucketBy(n, key).sortBy(key).option("path", path).saveAsTable(name)
    out = spark.table(name)
    out._scratch_path, out._scratch_table = path, name
    if _scopes:
        _scopes[-1].append(out)
    return out


def discard(df: DataFrame) -> None:
    """Delete a table made by ``materialise``; frames that still read it must not be used again."""
    path = getattr(df, "_scratch_path", None)
    if path:
        if name := getattr(df, "_scratch_table", None):
            df.sparkSession.sql(f"DROP TABLE IF EXISTS {name}")
        jvm, sc = df.sparkSession._jvm, df.sparkSession.sparkContext
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(sc._jsc.hadoopConfiguration()).delete(target, True)
        df._scratch_path = None


@contextmanager
def scope() -> Iterator[None]:
    """Deletes at its end the tables written inside it that ``kept`` has not handed on."""
    made: list[DataFrame] = []
    _scopes.append(made)
    try:
        yield
    finally:
        _scopes.pop()
        for df in made:
            discard(df)


def kept(df: DataFrame) -> DataFrame:
    """``df``, a table of the current scope, outlives it and belongs to the scope around it, if there is one."""
    if _scopes and any(x is df for x in _scopes[-1]):
        _scopes[-1][:] = [x for x in _scopes[-1] if x is not df]
        if len(_scopes) > 1:
            _scopes[-2].append(df)
    return df


def _width(col: Column, kind: T.DataType) -> Column:
    """Bytes of one value: exact for text, binary and flat arrays, elements times 16 for what is nested deeper."""
    if isinstance(kind, (T.StringType, T.BinaryType)):
        return F.octet_length(col)
    if isinstance(kind, T.ArrayType):
        if isinstance(kind.elementType, T.StringType):
            return F.octet_length(F.array_join(col, "", "")) + 8 * F.size(col)
        return F.size(col) * (8 if not isinstance(kind.elementType, (T.ArrayType, T.StructType, T.MapType)) else 16)
    if isinstance(kind, T.StructType):
        return sum((F.coalesce(_width(col[f.name], f.dataType), F.lit(0)) for f in kind.fields), F.lit(8))
    return F.lit(8)


def is_small(df: DataFrame, max_rows: int, max_bytes: int = BROADCAST_BYTES) -> bool:
    """Size check before a broadcast: true if ``df`` holds at most ``max_rows`` rows and ``max_bytes`` bytes."""
    wide = sum((F.coalesce(_width(F.col(f"`{f.name}`"), f.dataType), F.lit(0)) for f in df.schema.fields), F.lit(8)).cast("long")
    n, size = df.limit(max_rows + 1).select(wide.alias("b")).agg(F.count("*"), F.coalesce(F.sum("b"), F.lit(0))).first()
    return n <= max_rows and size <= max_bytes
