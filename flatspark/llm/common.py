"""Shared pieces of the training-data operators: the shared folder, tables and hashes."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of one blank each: space and \x09-\x0D.
BLANKS = b"\x20\x09\x0a\x0b\x0c\x0d"
#: A run of non-blank code points, for Java's and DuckDB's regular expressions.
WORD = r"[^\x20\x09-\x0D]+"
#: Stands for a null doc_id where ids are ordered: it is larger than all.
NO_ID = (1 << 63) - 1


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (spark.checkpoint.dir). Where the session names
    none, a folder of this machine if all runs on it (local master, as in tests); else an error."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if path:
        return path.rstrip("/")
    sc = spark.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isEmpty():
        return sc._jsc.sc().getCheckpointDir().get()
    if not sc.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    return _own_dir()


@lru_cache(maxsize=1)
def _own_dir() -> str:
    return tempfile.mkdtemp(prefix="flatspark-")


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write df as a table in the shared folder and read it back: cuts the lineage, and survives
    the loss of executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


def discard(*written: DataFrame) -> None:
    """Deletes tables of materialise() that nothing reads any more."""
    for df in written:
        sc = df.sparkSession.sparkContext
        path = sc._jvm.org.apache.hadoop.fs.Path(df._written_at)
        path.getFileSystem(sc._jsc.hadoopConfiguration()).delete(path, True)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def width(df: DataFrame, task_bytes: int = 16 << 20) -> int:
    """Partitions for a shuffle whose tasks hold their share in memory: those of the session, or more
    where the input's size (as stored; unknown for tables without files) asks for it."""
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    return max(partitions(df.sparkSession), min(-(-size // task_bytes), 200_000) if size < 1 << 55 else 1)


def rowkey(id_col: str = "doc_id", text_col: str = "text") -> Column:
    """Tells apart rows that share an id: a 64-bit hash of the text."""
    return F.xxhash64(F.coalesce(F.col(text_col), F.lit("")))


def utf8(batch_column) -> Iterator[bytes]:
    """The texts of an Arrow column as UTF-8 bytes, one at a time; null as no bytes."""
    for x in batch_column.cast("binary"):
        yield x.as_py() or b""


def mix64(x: np.ndarray) -> np.ndarray:
    """A finaliser that spreads the low bits of a 64-bit hash (multiply and shift rounds)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    return x


class PrefixHash:
    """Polynomial prefix hashes modulo 2**64 with an odd base.

    With H[i] the hash of the first i bytes, any substring's hash is (H[j]-H[i]) * base**-i: one
    subtraction and one product, so that equal substrings have equal hashes wherever they stand.
    """

    def __init__(self, base: int = 0x9E3779B97F4A7C15):
        self.base = base | 1
        self.inverse = pow(self.base, -1, 1 << 64)
        self.power = self.back = np.ones(1, np.uint64)

    def grow(self, n: int) -> None:
        if n > len(self.power):
            n = max(n, 2 * len(self.power))
            with np.errstate(over="ignore"):
                for name, b in (("power", self.base), ("back", self.inverse)):
                    x = np.full(n, b, np.uint64)
                    x[0] = 1
                    setattr(self, name, np.multiply.accumulate(x))

    def prefixes(self, data: np.ndarray) -> np.ndarray:
        self.grow(len(data) + 1)
        out = np.zeros(len(data) + 1, np.uint64)
        np.cumsum((data.astype(np.uint64) + np.uint64(1)) * self.power[: len(data)], out=out[1:])
        return out

    def spans(self, h: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (h[end] - h[start]) * self.back[start]
