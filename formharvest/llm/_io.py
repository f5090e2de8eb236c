"""Session helpers of the training-data operators: reading, scratch tables, size-checked broadcasts."""

from __future__ import annotations

import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of a key list (8-byte ids) that may be broadcast; beyond it the join shuffles.
BROADCAST_IDS = 500_000


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def ship(spark: SparkSession) -> None:
    """Sends this package to the executors once per context, so that workers can import it wherever they run."""
    sc = spark.sparkContext
    if getattr(sc, "_formharvest_shipped", False):
        return
    root = Path(__file__).resolve().parents[1]
    folder = Path(tempfile.mkdtemp(prefix="formharvest"))
    target = folder / "formharvest_pkg.zip"
    with zipfile.ZipFile(target, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, str(p.relative_to(root.parent)))
    sc.addPyFile(str(target))
    sc._formharvest_shipped = True


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder for written intermediate tables: spark.checkpoint.dir, or a local one where that is unset (tests)."""
    sc = spark.sparkContext
    base = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    if not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not hasattr(sc, "_formharvest_scratch"):
        sc._formharvest_scratch = "file://" + tempfile.mkdtemp(prefix="formharvest-scratch")
    return sc._formharvest_scratch


#: Rows of a written table for each of its files, where their number is known beforehand.
ROWS_PER_FILE = 250_000


def stage(df: DataFrame, tag: str, rows: int | None = None) -> DataFrame:
    """Writes a table to the shared folder and reads it back: lineage is cut and lost executors cost no recomputation.

    ``rows``: about how many rows it has, or an upper bound; tasks and files then go by that number, so that a
    small table isn't made by as many tasks as a large one. The folder goes at the end of the ``temporary`` block
    around, or else when the driver's JVM ends.
    """
    spark = df.sparkSession
    if rows is not None:
        df = df.coalesce(max(1, -(-rows // ROWS_PER_FILE)))
    path = f"{scratch_dir(spark)}/formharvest/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    files, hadoop = _file_system(spark, path)
    files.deleteOnExit(hadoop)
    if _SCOPES:
        _SCOPES[-1].append(path)
    return spark.read.schema(df.schema).parquet(path)


#: Paths of the tables written inside each open ``temporary`` block, innermost last.
_SCOPES: list[list[str]] = []


def _file_system(spark: SparkSession, path: str):
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), hadoop


@contextmanager
def temporary(spark: SparkSession) -> Iterator[Callable[[DataFrame, str], DataFrame]]:
    """Deletes the tables that are written inside the block when it ends.

    Yields a function that writes a result which outlives the block (it belongs to the block around).
    """
    _SCOPES.append([])

    def keep(df: DataFrame, tag: str) -> DataFrame:
        own = _SCOPES.pop()
        try:
            return stage(df, tag)
        finally:
            _SCOPES.append(own)

    try:
        yield keep
    finally:
        for path in _SCOPES.pop():
            files, hadoop = _file_system(spark, path)
            files.delete(hadoop, True)


def in_ids(df: DataFrame, ids: DataFrame, key: str, how: str = "left_semi") -> DataFrame:
    """Semi or anti join with a list of ids: broadcast behind a count, shuffled beyond ``BROADCAST_IDS``."""
    ids = ids.select(key).filter(F.col(key).isNotNull()).distinct()
    small = ids.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    return df.join(F.broadcast(ids) if small else ids.hint("shuffle_merge"), key, how)


def if_small(df: DataFrame, rows: int) -> DataFrame:
    """A table of one row per document, marked for broadcast if it has few enough rows (counted, or an upper bound)."""
    return F.broadcast(df) if rows <= BROADCAST_IDS else df


def crc_mod(column: str, modulus: int) -> Column:
    """crc32 of an id's decimal text, modulo."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % F.lit(modulus)
