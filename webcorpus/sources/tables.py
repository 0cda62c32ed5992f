"""The given tables, read with their columns checked, and a few file formats for lists and exports."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

# The columns that the engine relies on.
COLUMNS = {
    "pages": ("page_id", "url", "html"),
    "documents": ("doc_id", "text", "lang", "source"),
    "labels": ("doc_id", "quality", "toxic"),
    "benchmark": ("item_id", "text"),
    "conversations": ("conv_id", "turn", "role", "text"),
    "events": ("event_id", "ts", "user_id", "event_type", "value", "props"),
    "embeddings": ("vec_id", "embedding", "label"),
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A parquet table; a missing column fails here rather than deep inside a plan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    missing = [c for c in COLUMNS.get(name, ()) if c not in df.columns]
    if missing:
        raise ValueError(f"{name} lacks {', '.join(missing)}")
    return df


def html_files(spark: SparkSession, path: str) -> DataFrame:
    """Raw files as (url, content) for decoding by charset."""
    return spark.read.format("binaryFile").load(path).selectExpr("path AS url", "content")


def write_by(df: DataFrame, path: str, keys: list[str], max_records: int = 1_000_000) -> None:
    """A parquet sink laid out by keys, with bounded files."""
    df.write.option("maxRecordsPerFile", max_records).partitionBy(*keys).mode("overwrite").parquet(path)


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int = 64) -> None:
    """A table whose later joins on ``key`` need no exchange."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(name)


def stored_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the folder that the cluster shares (``spark.checkpoint.dir``; one is set where it is unset, on one machine)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if base is None:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("a cluster must name a shared folder in spark.checkpoint.dir")
        import tempfile

        base = tempfile.mkdtemp(prefix="corpus-shared-")
        spark.sparkContext.setCheckpointDir(base)
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"
