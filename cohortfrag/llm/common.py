"""Helpers shared by the operators of this subpackage.

Python operators run as ``mapInArrow`` over the columns they need, renamed to internal names first, so that
extra or clashing columns of the input never reach them. A batch is worked on in pieces of bounded text size,
so memory does not depend on the batch size that the session has set.
"""

from __future__ import annotations

import re
import tempfile
import uuid
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Characters of text that are worked on together in a Python worker (a longer text is worked on alone).
PIECE_CHARS = 1_500_000


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_dir(spark: SparkSession) -> str:
    """Folder shared by driver and executors: ``spark.checkpoint.dir`` of the session, else a local one in local mode, as in tests."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base:
        if not re.match(r"local(\[[^,]*(, *\d+)?\])?$", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = tempfile.mkdtemp(prefix="checkpoints-")
        spark.conf.set("spark.checkpoint.dir", base)
    return base.rstrip("/")


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` once to the shared folder and read it back: cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written = path
    return out


#: Session setting: the shuffle files of a query go as soon as it has ended, not when the JVM collects its plan.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def materialize_alone(df: DataFrame, label: str) -> DataFrame:
    """:func:`materialize`, after which the shuffles before the table are gone: for a table as large as what was shuffled."""
    conf = df.sparkSession.conf
    before = conf.get(CLEANUP, None)
    conf.set(CLEANUP, "true")
    try:
        # the setting is read when a plan is made
        return materialize(df.select("*"), label)
    finally:
        if before is None:
            conf.unset(CLEANUP)
        else:
            conf.set(CLEANUP, before)


def discard(df: DataFrame) -> None:
    """Delete a table that :func:`materialize` wrote and that no plan reads any more."""
    path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df._written)
    path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def held_out(doc_id: Column) -> Column:
    """True where crc32 of the id's text is divisible by 5 (a null id counts as the empty text)."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 5 == 0


def held_out_value(doc_id: int | None) -> bool:
    return zlib.crc32(b"" if doc_id is None else str(doc_id).encode()) % 5 == 0


def pieces(texts: list[str | None], limit: int = PIECE_CHARS) -> Iterator[tuple[int, list[str]]]:
    """(start, texts) runs whose total length stays within ``limit``; nulls become empty texts."""
    run: list[str] = []
    start = size = 0
    for i, text in enumerate(texts):
        text = text or ""
        if run and size + len(text) > limit:
            yield start, run
            start, run, size = i, [], 0
        run.append(text)
        size += len(text)
    if run:
        yield start, run


def segment_sums(values: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Sum of each consecutive run of ``values``; runs of length 0 give 0."""
    ends = np.cumsum(lengths)
    total = np.concatenate([np.zeros((1, *values.shape[1:]), dtype=np.float64 if values.dtype.kind == "f" else np.int64), np.cumsum(values, axis=0, dtype=np.float64 if values.dtype.kind == "f" else np.int64)])
    return total[ends] - total[ends - lengths]


def sampled(df: DataFrame, bound: int, key: Column, seed: int = 17) -> DataFrame:
    """A sample by hash of ``key`` whose expected size is at most ``bound`` rows; everything if there are fewer."""
    n = df.count()
    if n <= bound:
        return df
    return df.where(F.pmod(F.xxhash64(key, F.lit(seed)), F.lit(1 << 40)) < int((1 << 40) * bound / n))


#: Rows and bytes of a batch between the JVM and Python: Arrow buffers of tens of MB fragment an executor's native memory.
BATCH = {"spark.sql.execution.arrow.maxRecordsPerBatch": 1000, "spark.sql.execution.arrow.maxBytesPerBatch": 8 << 20}


def bounded_batches(df: DataFrame) -> DataFrame:
    """Lower the session's batch limits to ``BATCH`` where they are higher, for the Python operators over texts."""
    conf = df.sparkSession.conf
    for key, most in BATCH.items():
        now = conf.get(key, None)
        if now is None or not now.lstrip("-").isdigit() or not 0 < int(now) <= most:
            conf.set(key, most)
    return df


def text_columns(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Only the id and the text, as ``doc_id`` and ``text``."""
    bounded_batches(df)
    return df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))


def concat_lengths(parts: Iterable[bytes]) -> tuple[bytes, np.ndarray]:
    parts = list(parts)
    return b"".join(parts), np.fromiter(map(len, parts), dtype=np.int64, count=len(parts))


def free_name(df: DataFrame, name: str) -> str:
    """``name``, longer if the table has such a column."""
    while name.lower() in map(str.lower, df.columns):
        name += "_"
    return name
