"""Lineage cuts, fixed-point loops and plan printing."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; our own folder only where it is unset, as in tests."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        known = spark.sparkContext._jsc.sc().getCheckpointDir()
        if known.isDefined():
            path = known.get()
        elif spark.sparkContext.master.startswith("local") and "cluster" not in spark.sparkContext.master:
            path = "file://" + tempfile.mkdtemp(prefix="netfacility-checkpoint-")
            spark.sparkContext.setCheckpointDir(path)
        else:
            path = spark.conf.get("spark.sql.warehouse.dir")
    return path.rstrip("/")


def cut(df: DataFrame, name: str = "round") -> DataFrame:
    """A table in the shared folder in place of the plan: survives lost executors and keeps plans short."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/netfacility/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def fixpoint(step: Callable[[DataFrame], DataFrame], state: DataFrame, changed: Callable[[DataFrame, DataFrame], bool], max_rounds: int = 200, name: str = "round") -> tuple[DataFrame, int]:
    """Apply step until nothing changes; every round is cut.  Returns the state and the number of rounds."""
    state = cut(state, name)
    for i in range(1, max_rounds + 1):
        new = cut(step(state), name)
        if not changed(state, new):
            return new, i
        state = new
    raise RuntimeError(f"no fixed point after {max_rounds} rounds")


def explain(df: DataFrame) -> str:
    """The formatted physical plan as text."""
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
