"""Shared plumbing of the corpus operators: table reads, lineage cuts, checked broadcasts."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: What counts as white space between words, in Java regex syntax.
SPACE = r"[\x20\x09-\x0D]"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"
#: Letters that lower() would change although they lie outside A-Z.
NON_ASCII_UPPER = r"[\p{javaUpperCase}\p{javaTitleCase}&&[^A-Z]]"


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or (tests only) a local one."""
    set_already = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if set_already:
        return set_already.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    made = tempfile.mkdtemp(prefix="pdftree-shared-")
    spark.sparkContext.setCheckpointDir(made)
    return spark.sparkContext.getCheckpointDir().rstrip("/")


#: Folders to delete at the end of each scratch() that is open, the innermost last.
_SCRATCH: list[list[str]] = []


@contextmanager
def scratch(spark: SparkSession) -> Iterator[None]:
    """Deletes, when left, the tables that materialise() wrote inside; those kept pass to the scratch around it, if any."""
    _SCRATCH.append([])
    try:
        yield
    finally:
        for path in _SCRATCH.pop():
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def scratch_path(spark: SparkSession, label: str, keep: bool = False) -> str:
    """A new folder in the shared folder; the innermost scratch deletes it, or the one around that if it is kept."""
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    around = _SCRATCH[:-1] if keep else _SCRATCH
    if around:
        around[-1].append(path)
    return path


def materialise(df: DataFrame, label: str, keep: bool = False) -> DataFrame:
    """Write df as Parquet into the shared folder and read it back: a lineage cut that survives lost executors."""
    path = scratch_path(df.sparkSession, label, keep)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def measured_bytes(df: DataFrame) -> int:
    """Bytes of a (materialised) table's values: eight a number, the length of texts and blobs, eight an array element."""
    wide = [F.coalesce(F.octet_length(c), F.lit(0)) for c, kind in df.dtypes if kind in ("string", "binary")]
    wide += [F.greatest(F.size(c), F.lit(0)) * 8 for c, kind in df.dtypes if kind.startswith(("array", "map"))]
    one = sum(wide, F.lit(16 + 8 * (len(df.columns) - len(wide))))
    return df.agg(F.sum(one)).first()[0] or 0


def broadcast_if_small(df: DataFrame, limit: int = 48 << 20) -> DataFrame:
    """Broadcast a side whose measured bytes are within limit; beyond it Spark picks a shuffle join."""
    return F.broadcast(df) if measured_bytes(df) <= limit else df


def ascii_lower(text):
    """Lower-case A-Z only. lower() does it where no other capital letter occurs; translate() elsewhere."""
    return F.when(text.rlike(NON_ASCII_UPPER), F.translate(text, UPPER, LOWER)).otherwise(F.lower(text))


def unit_draw(*cols, salt: str = ""):
    """A uniform number in [0, 1) that Spark and DuckDB compute alike, from md5 of the columns as text."""
    key = F.concat_ws("|", *[c.cast("string") for c in cols], F.lit(salt))
    return F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)
