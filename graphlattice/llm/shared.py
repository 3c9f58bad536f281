"""Lineage cuts and small helpers shared by the operators of this subpackage."""

from __future__ import annotations

import uuid
from urllib.parse import urlparse

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphlattice.storage import cut, keep_track, shared_dir

__all__ = ["cut", "shared_dir"]

#: Words are runs of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"

def new_folder(spark: SparkSession, purpose: str) -> str:
    return keep_track(f"{shared_dir(spark)}/{purpose}-{uuid.uuid4().hex}")


def posix_folder(spark: SparkSession, purpose: str) -> str:
    """A new shared folder as a local path, for files that workers memory-map.

    Memory maps need a mounted folder (local mode, NFS, Lustre, FUSE); any other store raises ValueError.
    """
    url = urlparse(new_folder(spark, purpose))
    if url.scheme not in ("", "file"):
        raise ValueError(f"memory-mapped models need spark.checkpoint.dir on a mounted file system, not {url.scheme}://")
    return url.path


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lower_ascii(column):
    """Lower-case A-Z only.  Pure ASCII text takes the fast built-in; nothing else changes a non-ASCII letter."""
    text = F.coalesce(column, F.lit(""))
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(
        F.translate(text, _UPPER, _UPPER.lower())
    )


def word_count(column):
    """Number of words of a text; null has none."""
    return F.coalesce(F.regexp_count(column, F.lit(WORD)), F.lit(0)).cast("long")


def crc_mod(column, n: int):
    """crc32 of the id as text, modulo n; a null id counts as the empty text."""
    return F.pmod(F.crc32(F.coalesce(column.cast("string"), F.lit("")).cast("binary")), F.lit(n))


def has_column(df: DataFrame, name: str) -> bool:
    try:
        df.select(name)
    except AnalysisException:
        return False
    return True


def free_name(df: DataFrame, wanted: str) -> str:
    """A column name that df does not use yet."""
    taken = {c.lower() for c in df.columns}
    while wanted.lower() in taken:
        wanted = "_" + wanted
    return wanted


def one_row_each(df: DataFrame, key: list[str]) -> DataFrame:
    """Keep one row of each key.  Only rows whose key repeats are shuffled whole."""
    repeated = df.groupBy(*key).agg(F.count(F.lit(1)).alias("_n")).where("_n > 1").select(*[F.col(k).alias(f"_k{i}") for i, k in enumerate(key)])
    same = F.lit(True)
    for i, k in enumerate(key):
        same = same & df[k].eqNullSafe(repeated[f"_k{i}"])
    if repeated.isEmpty():
        return df
    single = df.join(repeated, same, "left_anti")
    several = df.join(repeated, same, "left_semi").dropDuplicates(key)
    return single.unionByName(several)
