"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The cluster's checkpoint folder.  Where none is set, a temporary one if all run on this
    machine, as in tests; else an error, as executors would not see each other's files."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isDefined():
            where = held.get()
        elif not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        else:
            where = tempfile.mkdtemp(prefix="corespan-")
            atexit.register(shutil.rmtree, where, ignore_errors=True)
            spark.sparkContext.setCheckpointDir(where)
    return where.rstrip("/")


def dropped(*tables: DataFrame | None) -> None:
    """Deletes the files of tables that ``stored`` gave and nothing reads any more."""
    for table in tables:
        path = None if table is None else table.__dict__.pop("stored_at", None)
        if path:
            spark = table.sparkSession
            path = spark._jvm.org.apache.hadoop.fs.Path(path)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def free_name(taken, want: str) -> str:
    """A column name that none of ``taken`` equals, whatever its case."""
    low = {c.lower() for c in taken}
    while want.lower() in low:
        want = f"_{want}"
    return want


#: Rows and bytes of an Arrow batch at most: batches of long texts and large sets then stay
#: small, in the executor as in its Python workers.
BATCH_ROWS, BATCH_BYTES = 2048, 16 << 20


def small_batches(df: DataFrame) -> DataFrame:
    """df, in a session whose Arrow batches are small (settings of a running session)."""
    conf = df.sparkSession.conf
    for key, most in (("maxRecordsPerBatch", BATCH_ROWS), ("maxBytesPerBatch", BATCH_BYTES)):
        now = int(str(conf.get(f"spark.sql.execution.arrow.{key}")).rstrip("bB"))
        if now <= 0 or now > most:
            conf.set(f"spark.sql.execution.arrow.{key}", str(most))
    return df


def stored(df: DataFrame, what: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: lineage ends here,
    a lost executor costs nothing already written, and later uses don't recompute it."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    table = spark.read.schema(df.schema).parquet(path)
    table.__dict__["stored_at"] = path
    return table
