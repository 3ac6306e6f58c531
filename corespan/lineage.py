"""Where iterations keep their state, so that plans stay short and lost executors cost little."""

from __future__ import annotations

import atexit
import json
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (spark.checkpoint.dir).  Where none is set,
    a temporary one if all run on this machine, as in tests; else an error, as executors
    would not see each other's files."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isDefined():
            return held.get().rstrip("/")
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        where = tempfile.mkdtemp(prefix="corespan-")
        atexit.register(shutil.rmtree, where, ignore_errors=True)
        spark.sparkContext.setCheckpointDir(where)
    return where.rstrip("/")


def new_path(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"


def settled(df: DataFrame, what: str, path: str | None = None) -> DataFrame:
    """``df`` written to the shared folder and read back: later uses neither recompute it nor
    carry its plan."""
    return settled_with(df, what, path)[0]


def settled_with(df: DataFrame, what: str, path: str | None = None, **facts: Column) -> tuple[DataFrame, dict]:
    """The same, and aggregates over its rows, seen while they are written: one job, not two."""
    spark, path = df.sparkSession, path or new_path(df.sparkSession, what)
    schema, seen = df.schema, None
    if facts:
        seen = Observation()
        df = df.observe(seen, *[c.alias(k) for k, c in facts.items()])
    df.write.mode("overwrite").parquet(path)
    return settled_before(spark, path, schema), seen.get if seen else {}


def settled_before(spark: SparkSession, path: str, schema=None) -> DataFrame:
    """A table that was settled at a path."""
    table = (spark.read.schema(schema) if schema else spark.read).parquet(path)
    table.__dict__["settled_at"] = path
    return table


def forget(*tables: DataFrame | None) -> None:
    """Deletes the files of settled tables that nothing reads any more."""
    for table in tables:
        if table is not None and (path := table.__dict__.pop("settled_at", None)):
            remove(table.sparkSession, path)


def remove(spark: SparkSession, path: str) -> None:
    path = spark._jvm.org.apache.hadoop.fs.Path(path)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


class Manifest:
    """Progress of a long run, as one small JSON file a step, written after its data."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder.rstrip("/")

    def write(self, step: int, **facts) -> None:
        row = self.spark.createDataFrame([(step, json.dumps(facts))], "step int, facts string")
        row.coalesce(1).write.mode("overwrite").json(f"{self.folder}/step={step}")

    def last(self) -> tuple[int, dict] | None:
        jvm = self.spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(self.folder)
        if not path.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(path):
            return None
        row = self.spark.read.json(self.folder).orderBy("step", ascending=False).select("step", "facts").first()
        return (int(row.step), json.loads(row.facts)) if row else None
