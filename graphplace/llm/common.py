"""Helpers shared by the training-data operators: shared storage, Arrow mapping, word splitting."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The white space that separates words in every contract here: blank and U+0009 to U+000D.
SPACES = " \t\n\x0b\x0c\r"
WORD_BREAK = r"[\x20\x09-\x0D]+"
#: Rows and bytes of text converted to Python strings at a time inside an Arrow batch; bounds a worker's memory (one longer row goes alone).
SLICE_ROWS, SLICE_BYTES = 128, 2 << 20

_own_dir: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir; a temporary one only where that is unset and one machine does all (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not _own_dir:
        _own_dir.append(tempfile.mkdtemp(prefix="graphplace-"))
    return "file://" + _own_dir[0]


def persist_shared(df: DataFrame, label: str) -> DataFrame:
    """Cut lineage: write df as Parquet in the shared folder and read it back.

    The copy survives the loss of executors, and its size is known to the planner from its files.
    """
    return at_path(df, f"{shared_dir(df.sparkSession)}/graphplace-{label}-{uuid.uuid4().hex}")


def at_path(df: DataFrame, path: str) -> DataFrame:
    df.write.mode("overwrite").parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    back._graphplace_path = path  # type: ignore[attr-defined]
    return back


def drop_shared(df: DataFrame) -> None:
    """Delete a table of persist_shared() that no plan reads any more."""
    path = getattr(df, "_graphplace_path", None)
    if path:
        jvm, sc = df.sparkSession._jvm, df.sparkSession.sparkContext
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(sc._jsc.hadoopConfiguration()).delete(target, True)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/pages.parquet")


def words_of(text: Column) -> Column:
    """Array of a text's words; empty for null and for blank texts."""
    trimmed = F.btrim(F.coalesce(text, F.lit("")), F.lit(SPACES))
    return F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, WORD_BREAK))


def slices(batch, rows: int = SLICE_ROWS, most: int = SLICE_BYTES) -> Iterator:
    """An Arrow batch in pieces of at most so many rows, and so many bytes of strings unless a row alone has more."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as pc

    held = np.zeros(batch.num_rows, np.int64)
    for column in batch.columns:
        if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) or pa.types.is_binary(column.type):
            held += pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False)
    total = np.concatenate([[0], np.cumsum(held)])
    at = 0
    while at < batch.num_rows:
        end = max(at + 1, min(at + rows, int(np.searchsorted(total, total[at] + most, side="right")) - 1))
        yield batch.slice(at, end - at)
        at = end


#: Rows of an Arrow batch of whole texts, in the JVM and in a worker, where a caller asks for less than Spark's 10,000.
BATCH_ROWS = 1000


def small_batches(spark: SparkSession) -> None:
    """From now on this session hands Python BATCH_ROWS rows at a time at most. Results don't depend on it."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name, "10000")) <= BATCH_ROWS:
        spark.conf.set(name, str(BATCH_ROWS))


def map_rows(df: DataFrame, make: Callable[[], Callable[[list], list[tuple]]], schema: str, end: Callable[[], None] | None = None) -> DataFrame:
    """Arrow-batched map. make() runs once a task and returns a function from a slice of rows
    (a list of columns as Python lists) to result tuples; slices keep memory bounded. end() runs after a task's last row:
    the worker process serves other tasks."""
    from pyspark.sql.types import StructType

    target = StructType.fromDDL(schema) if hasattr(StructType, "fromDDL") else None

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa
        from pyspark.sql.pandas.types import to_arrow_schema

        work, arrow = make(), to_arrow_schema(target)
        for batch in batches:
            for part in slices(batch):
                rows = work([part.column(i).to_pylist() for i in range(part.num_columns)])
                cols = list(zip(*rows)) if rows else [[] for _ in arrow]
                yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(cols, arrow)], schema=arrow)
        batch = part = rows = cols = None
        if end:
            end()
        pa.default_memory_pool().release_unused()

    return df.mapInArrow(run, schema)
