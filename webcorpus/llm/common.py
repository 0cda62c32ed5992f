"""Shared plumbing of the training-data operators: bounded Arrow batches, shared folders, input preparation."""

from __future__ import annotations

import ctypes
import gc
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Text bytes that one call of a batch function sees (a single longer text makes a batch of its own).
BATCH_BYTES = 4 << 20


#: What a Python worker keeps between its tasks: by module, how to let go of it. A worker outlives stages.
kept: dict[str, Callable[[], None]] = {}
_serving = ""


def give_back() -> None:
    """Memory that is free inside this process goes back to the system."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def serve(module: str) -> None:
    """A task of ``module`` begins in this worker: what the worker kept for other modules goes."""
    global _serving
    if module == _serving:
        return
    _serving = module
    for name, let_go in kept.items():
        if name != module:
            let_go()
    gc.collect()
    give_back()


def served(run: Callable, module: str | None = None) -> Callable:
    """``run`` for ``mapInArrow``, as a task that holds no more of its worker's memory than its own module needs."""
    module = module or run.__module__

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        serve(module)
        yield from run(batches)
        give_back()

    return task


def text_slices(batch: pa.RecordBatch, text: int, limit: int = BATCH_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows whose texts hold about ``limit`` bytes, so that Python's copy stays bounded."""
    if batch.num_rows == 0:
        return
    sizes = pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy(zero_copy_only=False)
    block = (np.cumsum(sizes.astype(np.int64)) // limit).astype(np.int64)
    cuts = [0, *(np.flatnonzero(np.diff(block)) + 1).tolist(), batch.num_rows]
    for a, b in zip(cuts, cuts[1:]):
        if b > a:
            yield batch.slice(a, b - a)


def over_texts(
    df: DataFrame,
    text_col: str,
    keep: list[str],
    schema: str,
    fn: Callable[[list[str], pa.RecordBatch], list[pa.Array]],
    limit: int = BATCH_BYTES,
) -> DataFrame:
    """Map-only pass: ``fn(texts, kept columns)`` gives the columns of ``schema`` for bounded batches.

    Only ``keep`` and the text leave the scan, under private names, so other columns of the input, whatever
    they are called, can't clash. A null text reaches ``fn`` as the empty string.
    """
    names = [f"_k{i}" for i in range(len(keep))]
    narrow = df.select(*(df[c].alias(n) for c, n in zip(keep, names)), df[text_col].cast("string").alias("_text"))
    out_names = [f.name for f in _parse(df.sparkSession, schema).fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, len(names), limit):
                texts = [x or "" for x in part.column(len(names)).to_pylist()]
                yield pa.RecordBatch.from_arrays(fn(texts, part), names=out_names)

    return narrow.mapInArrow(served(run, fn.__module__), schema)


def _parse(spark: SparkSession, ddl: str):
    from pyspark.sql.types import StructType

    return StructType.fromDDL(ddl)


def shared_dir(spark: SparkSession, name: str) -> str:
    """A fresh path in the folder that all executors share (``spark.checkpoint.dir``; set only where it is unset, on one machine)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("a cluster must name a shared folder in spark.checkpoint.dir")
        import tempfile

        base = tempfile.mkdtemp(prefix="corpus-shared-")
        spark.sparkContext.setCheckpointDir(base)
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write a table to the shared folder and read it again: cuts lineage and survives the loss of executors."""
    path = shared_dir(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def remove(*tables: DataFrame) -> None:
    """Remove tables of ``materialise`` that no plan reads any more."""
    for t in tables:
        jvm, conf = t.sparkSession._jvm, t.sparkSession._jsc.hadoopConfiguration()
        path = jvm.org.apache.hadoop.fs.Path(t.stored_at)
        path.getFileSystem(conf).delete(path, True)


def crc32_of_id(col) -> F.Column:
    """CRC-32 of an id written as text (splits of rows into folds)."""
    return F.crc32(col.cast("string").cast("binary"))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
