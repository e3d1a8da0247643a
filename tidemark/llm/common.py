"""Shared plumbing: tables in the shared folder, table loading, digests."""

from __future__ import annotations

import ctypes
import sys
import tempfile
import threading
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

DOCUMENT_COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
#: White space of every word definition here: space and the six ASCII controls 9..13.
WORD = r"[^\x20\x09-\x0D]+"


def small_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Arrow batches of whole texts stay at a few MB, in the JVM and in Python."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(key, "10000")) > rows:
        spark.conf.set(key, str(rows))


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    small_batches(spark)
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def qualified(spark: SparkSession, path: str) -> str:
    """The path with its scheme, as the cluster's default file system resolves it."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).makeQualified(p).toString()


def shared_dir(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``; where it is unset, one of our own, in local mode only."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        sc = spark.sparkContext
        named = sc.getCheckpointDir()
        if not named:
            if not (sc.master == "local" or sc.master.startswith("local[")):
                raise ValueError(f"spark.checkpoint.dir must name a folder that all executors of {sc.master} share")
            named = tempfile.mkdtemp(prefix="tidemark-")
            sc.setCheckpointDir(named)
    return qualified(spark, named)


def fresh_dir(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write a table to the shared folder and read it back: cuts lineage, freezes row ids and
    random choices, and survives lost executors."""
    small_batches(df.sparkSession)
    path = fresh_dir(df.sparkSession, name)
    with _tidy(df.sparkSession):
        df.write.parquet(path)
    table = df.sparkSession.read.schema(df.schema).parquet(path)
    table.written_at = path
    if scopes := getattr(_OPEN, "scopes", None):
        scopes[-1].tables.append(table)
    return table


@contextmanager
def _tidy(spark: SparkSession) -> Iterator[None]:
    """A query that runs within takes its shuffle files along when it ends; else they stay until the driver
    happens to collect garbage."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


_OPEN = threading.local()


class scratch:  # noqa: N801
    """Tables that ``materialise`` writes within are deleted at the end, but for those to ``keep``, which a lazy
    result reads; these pass to the scope around, if there is one."""

    def __enter__(self) -> "scratch":
        self.tables: list[DataFrame] = []
        self.kept: list[DataFrame] = []
        _OPEN.scopes = [*getattr(_OPEN, "scopes", []), self]
        return self

    def keep(self, *tables: DataFrame) -> None:
        self.kept += tables

    def __exit__(self, *error) -> None:
        _OPEN.scopes = _OPEN.scopes[:-1]
        stay = {t.written_at for t in self.kept}
        release(*(t for t in self.tables if t.written_at not in stay))
        if _OPEN.scopes:
            _OPEN.scopes[-1].tables += [t for t in self.tables if t.written_at in stay]


def release(*tables: DataFrame | None) -> None:
    """Deletes tables that ``materialise`` wrote and that no lazy result reads any more."""
    for t in tables:
        path = getattr(t, "written_at", None)
        if path:
            remove(t.sparkSession, path)


def remove(spark: SparkSession, path: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def shuffle_width(spark: SparkSession) -> int:
    return max(2, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))


def split_join(rows: DataFrame, keys: DataFrame, on: list[str], weight: str, how: str = "inner") -> DataFrame:
    """``rows`` joined with ``keys`` (a written table: one row for each key, ``weight`` its number of rows),
    where single keys may hold very many rows.  Keys with more than the 8 * width-th part of all weight are
    at most 8 * width, so they are broadcast; only the others meet by shuffle."""
    share = 8 * shuffle_width(rows.sparkSession)
    total = keys.agg(F.sum(weight)).first()[0] or 0
    heavy = F.col(weight) * share > F.lit(total)
    hot, cold = F.broadcast(keys.where(heavy)), keys.where(~heavy)
    rest = rows.join(hot.select(*on), on, "left_anti")
    return rows.join(hot, on, how).unionByName(rest.join(cold, on, how))


def texts(batch: pa.RecordBatch, name: str = "text") -> Iterator[bytes | None]:
    """UTF-8 bytes of a column, one value at a time, so that a batch is never held twice."""
    column = batch.column(name).cast(pa.binary())
    for i in range(len(column)):
        yield column[i].as_py()


def lean(run: Callable, tokenizer: bool = False) -> Callable:
    """An Arrow function whose worker gives memory back: large arrays are mapped on their own, and what the
    allocators keep is released when the task ends (workers are reused by later stages).  The worker's tokenizer goes as soon as
    it runs something else."""

    def wrapped(batches):
        packing = sys.modules.get("tidemark.llm.packing")
        if packing and not tokenizer:
            packing.shared_tokenizer.cache_clear()
        libc = ctypes.CDLL(None)
        if hasattr(libc, "mallopt"):
            libc.mallopt(-3, 1 << 20)  # M_MMAP_THRESHOLD
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            if hasattr(libc, "malloc_trim"):
                libc.malloc_trim(0)

    return wrapped
