"""What the operators of this package share: reading tables, cutting lineage, words, Arrow batches."""

from __future__ import annotations

import atexit
import ctypes
import os
import re
import tempfile
import uuid
from collections.abc import Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: A word is a run of characters other than the six ASCII white-space characters.
WORD = re.compile("[^\x20\x09-\x0d]+")
_SPACES = "[\\x20\\x09-\\x0D]+"
_STAGED: list[tuple[SparkSession, str]] = []
#: Bytes of an Arrow batch. The default of 64 MB is held several times over by each task: in the JVM's buffers, in the
#: worker that reads it, and in what the allocators of both keep.
BATCH_BYTES = 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table. Python workers are told where this package lies, wherever the driver was started, and get
    batches of BATCH_BYTES at most (a runtime setting of the session)."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES)
    env, root = spark.sparkContext.environment, str(Path(__file__).resolve().parents[2])
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(filter(None, [env.get("PYTHONPATH"), root]))
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def words_of(text: str | None) -> list[str]:
    return WORD.findall(text) if text else []


def ascii_lower(text: str) -> str:
    """Lower-cases A-Z alone, so that no character changes its length."""
    return text.encode("utf-8", "surrogatepass").lower().decode("utf-8", "surrogatepass")


def ascii_words(text: str | None) -> list[bytes]:
    """The words of a text with A-Z lower-cased, as UTF-8: bytes.split() parts at the same six characters."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def words_col(text: Column) -> Column:
    """The words of a text as an array; null gives an empty array."""
    split = F.split(F.coalesce(text, F.lit("")), _SPACES)
    return F.filter(split, lambda w: w != "")


def ascii_lower_col(text: Column) -> Column:
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def bucket_of(key: Column, modulus: int) -> Column:
    """crc32 of the key as text, modulo `modulus`; a null key counts as an empty text."""
    return F.crc32(F.coalesce(key.cast("string"), F.lit("")).cast("binary")) % modulus


def shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster shares, as spark.checkpoint.dir names it. Only a local session may go without."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir is unset: the operators need a folder that driver and executors share")
    if not hasattr(shared_dir, "own"):
        shared_dir.own = tempfile.mkdtemp(prefix="relrank-stages-")
    return f"file://{shared_dir.own}"


def staged(df: DataFrame) -> DataFrame:
    """Writes `df` to the shared folder and reads it again: a lost executor then costs no recomputation of what
    stands before. The tables go when the Python process ends, or by drop_staged(). Shuffle files of the write go as
    soon as the driver's JVM collects what refers to them, which is asked for here: on a long chain of steps they would
    otherwise fill the executors' disks."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/relrank-stages/{uuid.uuid4().hex}"
    df.write.parquet(path)
    if not _STAGED:
        atexit.register(drop_staged)
    _STAGED.append((spark, path))
    spark.sparkContext._jvm.System.gc()
    out = spark.read.schema(df.schema).parquet(path)
    out._relrank_path = path
    return out


def staged_tables() -> frozenset[str]:
    """The paths of the tables that staged() has written."""
    return frozenset(path for _, path in _STAGED)


def drop_staged(only: DataFrame | None = None, since: frozenset[str] | None = None, but: DataFrame | None = None) -> None:
    """Deletes tables that staged() has written: one, or all but those of an earlier staged_tables() and one other."""
    keep = {getattr(but, "_relrank_path", None)} | (since or frozenset())
    for entry in list(_STAGED):
        spark, path = entry
        if path in keep or only is not None and path != getattr(only, "_relrank_path", None):
            continue
        _STAGED.remove(entry)
        try:
            jvm = spark.sparkContext._jvm
            at = jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
        except Exception:  # noqa: BLE001  the session may be over
            pass


def slices(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    """Arrow batches in parts of a few rows, without copies: what a worker holds besides the batch stays small."""
    for b in batches:
        for i in range(0, b.num_rows, rows):
            yield b.slice(i, rows)
        del b
        pa.default_memory_pool().release_unused()
    give_back()


def give_back() -> None:
    """Returns what the C library's allocator holds unused to the system, where it can: a worker lives on, and serves
    other stages."""
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)
