"""Cutting lineage between the rounds of a loop."""

from __future__ import annotations

import re
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: Results of at most this many rows are held by the driver and travel with the plans that use them.
LOCAL_ROWS = 10_000


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only a single-machine session
    may do without one, and gets a temporary folder."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        if current.isDefined():
            return current.get()
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        at = tempfile.mkdtemp(prefix="graphkeep-")
        spark.sparkContext.setCheckpointDir(at)
    return at


def clear(spark: SparkSession) -> None:
    """Deletes what loops have written into the shared folder in this session; call it once the
    states and answers that read those tables aren't needed any more."""
    jvm, at = spark.sparkContext._jvm, f"{shared_dir(spark).rstrip('/')}/{_folder(spark)}"
    path = jvm.org.apache.hadoop.fs.Path(at)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def _folder(spark: SparkSession) -> str:
    """One folder for each application, so that clear() touches no other's tables."""
    return f"graphkeep-{spark.sparkContext.applicationId}"


def cut(df: DataFrame, name: str = "cut", small: bool = True) -> DataFrame:
    """cut_counted() without the count."""
    return cut_counted(df, name, small)[0]


def cut_counted(df: DataFrame, name: str = "cut", small: bool = True) -> tuple[DataFrame, int]:
    """df without its lineage, and its number of rows.

    Results of up to LOCAL_ROWS rows become local relations: planning and joining them costs next
    to nothing, which is what the many small rounds of an update need. A larger result is written
    as Parquet into the shared folder and read back, so the next round's plan starts at a scan
    with exact sizes and lost executors can't force earlier rounds to run again. Callers that
    expect a large result, such as a loop whose last round was large, pass small=False, which
    saves the first try.
    """
    if small:
        rows = df.limit(LOCAL_ROWS + 1).toArrow()
        if rows.num_rows <= LOCAL_ROWS:
            return _local(df, rows), rows.num_rows
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{_folder(spark)}/{name}-{uuid.uuid4().hex}"
    counted = Observation()
    df.observe(counted, F.count(F.lit(1)).alias("n")).write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), counted.get["n"]


def _local(like: DataFrame, rows: pa.Table) -> DataFrame:
    # createDataFrame() loses rows of a table whose first chunks are empty, so there is one chunk.
    rows = rows.combine_chunks()
    out = like.sparkSession.createDataFrame(rows, schema=like.schema)
    out._held_rows = rows
    return out


def held_rows(df: DataFrame) -> int | None:
    """How many rows a result has that cut() holds as a local relation; None of any other."""
    rows = getattr(df, "_held_rows", None)
    return None if rows is None else rows.num_rows


def union_all(frames: list[DataFrame]) -> DataFrame:
    """The union by name. Local relations that are small together become one, so that a long loop's
    union doesn't fall into many tiny tasks."""
    held = [getattr(f, "_held_rows", None) for f in frames]
    small = [h for h in held if h is not None]
    if len(small) > 1 and sum(h.num_rows for h in small) <= LOCAL_ROWS:
        first = next(f for f, h in zip(frames, held) if h is not None)
        merged = _local(first, pa.concat_tables([h.select(small[0].column_names).cast(small[0].schema) for h in small]))
        frames = [merged] + [f for f, h in zip(frames, held) if h is None]
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out
