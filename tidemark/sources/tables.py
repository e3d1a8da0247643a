"""Tables: loading with a schema check, the shared folder, ranked layouts."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, folder: str, name: str, columns: list[str] | None = None, schema: dict[str, str] | None = None) -> DataFrame:
    """Parquet table; ``schema`` (column -> type) is checked, ``columns`` are pruned at the scan."""
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    if schema:
        have = dict(df.dtypes)
        wrong = {c: (t, have.get(c)) for c, t in schema.items() if have.get(c) != t}
        if wrong:
            raise ValueError(f"{name}: expected and found types differ: {wrong}")
    return df.select(*columns) if columns else df


def register(spark: SparkSession, folder: str, names=TABLES) -> None:
    """Temp views for SQL users."""
    for n in names:
        load(spark, folder, n).createOrReplaceTempView(n)


def shared_dir(spark: SparkSession) -> str:
    """The folder that ``spark.checkpoint.dir`` names.  Where it is unset, a folder of our own, in local mode
    only: on a cluster a folder of the driver's machine would lose what executors write."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        master = spark.sparkContext.master
        if not (master == "local" or master.startswith("local[")):
            raise ValueError(f"spark.checkpoint.dir must name a folder that all executors of {master} share")
        named = tempfile.mkdtemp(prefix="tidemark-")
        spark.sparkContext.setCheckpointDir(named)
    return named


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str) -> DataFrame:
    """A table in the shared folder: frozen, without lineage, readable by all executors."""
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_ranked(spec, i: int, path: str, parts: int | None = None) -> None:
    """Input i clustered by falling bound: range partitions, sorted inside, bound stored, so that a
    threshold on the bound skips files and row groups by their statistics."""
    df = spec.prepared(i)
    order = spec.order(i)
    n = parts or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    df.repartitionByRange(n, *order).sortWithinPartitions(*order).write.mode("overwrite").parquet(path)


def read_ranked(spark: SparkSession, path: str, bound: str, high: float | None, low: float | None) -> DataFrame:
    """Rows with low <= bound < high; the filter reaches the scan."""
    df = spark.read.parquet(path)
    if low is not None:
        df = df.where(F.col(bound) >= F.lit(low))
    return df.where(F.col(bound) < F.lit(high)) if high is not None else df


def sink(df: DataFrame, path: str, kind: str) -> None:
    """CSV, JSON, ORC or Parquet."""
    df.write.mode("overwrite").format(kind).options(**({"header": "true"} if kind == "csv" else {})).save(path)


def source(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).format(kind).options(**({"header": "true"} if kind == "csv" else {})).load(path)
