"""Durable intermediate tables in the shared folder that the session names."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Rows of an Arrow batch while a durable table is written: wide rows make large batches, and a task holds several copies of one.
ARROW_ROWS, BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch", 1_000


def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``. Only a local session, where all tasks share this machine's disk, may do without: it gets a temporary one."""
    if found := spark.conf.get("spark.checkpoint.dir", None):
        return found.rstrip("/")
    if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
        raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    return f"file://{tempfile.gettempdir()}/graphshard-shared"


def durable(df: DataFrame, label: str) -> DataFrame:
    """Writes ``df`` as Parquet under the shared folder and reads it again: its lineage ends there, and a lost executor costs only a re-read."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    held = spark.conf.get(ARROW_ROWS)
    try:
        if not 0 < int(held) <= BATCH_ROWS:
            spark.conf.set(ARROW_ROWS, str(BATCH_ROWS))
        df.write.parquet(path)
    finally:
        spark.conf.set(ARROW_ROWS, held)
    return spark.read.schema(df.schema).parquet(path)


def drop_durable(*tables: DataFrame) -> None:
    """Removes the files of durable tables that nothing will read again."""
    for df in tables:
        jvm = df.sparkSession._jvm
        conf = df.sparkSession._jsc.hadoopConfiguration()
        for parent in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
            path = jvm.org.apache.hadoop.fs.Path(parent)
            path.getFileSystem(conf).delete(path, True)
