"""Driver loops over DataFrames that cut lineage by tables in the folder named in spark.checkpoint.dir."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

_own: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not _own:
        _own.append(tempfile.mkdtemp(prefix="graphplace-"))
    return "file://" + _own[0]


def cut(df: DataFrame) -> DataFrame:
    """A copy of df without lineage that survives lost executors."""
    path = f"{shared_folder(df.sparkSession)}/graphplace-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def until_fixpoint(state: DataFrame, step: Callable[[DataFrame], DataFrame], moved: Callable[[DataFrame, DataFrame], bool], max_iter: int) -> DataFrame:
    """Apply step until moved(old, new) is false; every round's state is cut."""
    state = cut(state)
    for _ in range(max_iter):
        new = cut(step(state))
        if not moved(state, new):
            return new
        state = new
    return state
