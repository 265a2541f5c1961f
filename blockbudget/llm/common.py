"""Tables, shared folders and byte-level text helpers used by every operator of this subpackage."""

from __future__ import annotations

import atexit
import tempfile
import uuid
import zlib

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Separators of words: the six ASCII white-space bytes; bytes.split() cuts at exactly these.
WORD_CLASS = "[^\\x20\\x09-\\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def unused(name: str, columns: list[str]) -> str:
    """``name``, with as many underscores behind it as it takes to be none of ``columns`` (Spark ignores case)."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where the session names none."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        found = tempfile.mkdtemp(prefix="blockbudget_")
        spark.conf.set("spark.checkpoint.dir", found)
    return found


#: Bytes of rows that are handed to a Python worker at once.
BATCH_BYTES = 8 << 20


def bounded_batches(df: DataFrame) -> DataFrame:
    """``df`` as it is, in a session that hands long texts to Python in batches of bounded size."""
    df.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    return df


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a settled table that no plan reads any more."""
    try:
        jvm = spark._jvm
        where = jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
    except Exception:  # the session may be gone by now, and with it the need
        pass


def settle_at(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    """``settle``, and the path of the table; what is not removed before goes when the driver ends."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}_{uuid.uuid4().hex}"
    df.write.parquet(path)
    atexit.register(remove, spark, path)
    return spark.read.schema(df.schema).parquet(path), path


def settle(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: short lineage that survives lost executors."""
    return settle_at(df, name)[0]


def remainder(key: Column, m: int) -> Column:
    """crc32 of the key's decimal text modulo m; null keys count as the empty text."""
    return F.pmod(F.crc32(F.coalesce(key.cast("string"), F.lit(""))), F.lit(m))


def remainder_of(key: int | None, m: int) -> int:
    return zlib.crc32(b"" if key is None else str(key).encode()) % m


_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix64(x: np.ndarray, salt: int = 0) -> np.ndarray:
    """A bijective scrambling of 64-bit words (the finaliser of splitmix)."""
    z = x + np.uint64((0x9E3779B97F4A7C15 * (salt + 1)) & 0xFFFFFFFFFFFFFFFF)
    z = (z ^ (z >> np.uint64(30))) * _M1
    z = (z ^ (z >> np.uint64(27))) * _M2
    return z ^ (z >> np.uint64(31))
