"""Small helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Runs of anything but ASCII white space (fixed by the operators' contracts).
WORD = r"[^\x20\x09-\x0D]+"


def let(value: Column, body) -> Column:
    """Bind ``value`` once per row and hand it to ``body``.

    Catalyst may inline a projected column into a lambda and evaluate it again for each
    array element; a lambda variable is evaluated exactly once.
    """
    return F.element_at(F.transform(F.array(value), body), 1)


def text_of(column: str = "text") -> Column:
    return F.coalesce(F.col(column), F.lit(""))


def words_of(text: Column) -> Column:
    """Words as an array; a text without words gives an empty array."""
    return F.regexp_extract_all(text, F.lit(f"({WORD})"), F.lit(1))


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Names for internal columns that ``df`` has none of."""
    taken, lead = {c.lower() for c in df.columns}, "__"
    while any((lead + n).lower() in taken for n in names):
        lead += "_"
    return [lead + n for n in names]


def col(name: str) -> Column:
    """A column by its plain name, dots included."""
    return F.col("`" + name.replace("`", "``") + "`")


def thinned(df: DataFrame, key: Column, rows: int, most: int) -> DataFrame:
    """Of ``rows`` rows those whose hash falls in a share that holds about twice ``most``; all, if they are few."""
    if rows <= 4 * most:
        return df
    return df.where(F.pmod(F.xxhash64(F.lit(1), key), F.lit(1 << 40)) < int(2.0 * most * (1 << 40) / rows))


def give_back() -> None:
    """Returns freed memory of a Python worker to the machine; the allocators would keep much of it until the worker ends."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc's
    if trim is not None:
        trim(0)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_dir(spark: SparkSession) -> str:
    """A new folder below the one that driver and executors share.

    The cluster names it in ``spark.checkpoint.dir``; only where nothing is set and all runs on one
    machine (tests) a temporary folder is used.
    """
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = "file://" + tempfile.mkdtemp(prefix="shared-")
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(base)
    return f"{base.rstrip('/')}/{uuid.uuid4().hex}"


def cut(df: DataFrame) -> DataFrame:
    """Cut lineage with a reliable checkpoint in the shared folder."""
    if not df.sparkSession.sparkContext.getCheckpointDir():
        shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)
