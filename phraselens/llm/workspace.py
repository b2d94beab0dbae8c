"""Shared-folder tables that cut lineage, and small helpers common to the operators."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the word rule, as one-byte characters: space and 0x09 to 0x0D.
BLANKS = " \t\n\x0b\x0c\r"


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors see: ``spark.checkpoint.dir`` of the session.

    Where it is unset (tests, one machine) a temporary folder is made and used instead.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    context = spark.sparkContext
    held = context._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get().rstrip("/")
    if not spark.conf.get("spark.master", "local").startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    made = tempfile.mkdtemp(prefix="phraselens-")
    context.setCheckpointDir(made)
    return context._jsc.sc().getCheckpointDir().get().rstrip("/")


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder through the Hadoop file system it lives in."""
    jvm = spark.sparkContext._jvm
    if jvm is None:
        return
    place = jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)


class Workspace:
    """Intermediate tables of one operator call, under the shared folder.

    ``cut`` writes a frame as Parquet and reads it back, so a lost executor costs a re-read and
    not a recomputation. Tables that the returned frame still reads are removed at exit.
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
        atexit.register(self._close)

    def cut(self, frame: DataFrame, name: str) -> DataFrame:
        where = f"{self.path}/{name}"
        frame.write.mode("overwrite").parquet(where)
        return self.spark.read.schema(frame.schema).parquet(where)

    def drop(self, name: str) -> None:
        remove(self.spark, f"{self.path}/{name}")

    def _close(self) -> None:
        try:
            remove(self.spark, self.path)
        except Exception:  # the session may be gone already
            pass


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def free_names(frame: DataFrame, *wanted: str) -> list[str]:
    """Names for helper columns that no column of the frame has, whatever their case."""
    taken, out = {c.lower() for c in frame.columns}, []
    for name in wanted:
        name = f"_{name}"
        while name in taken:
            name = f"_{name}"
        taken.add(name)
        out.append(name)
    return out


def small(frame: DataFrame, rows: int, max_bytes: int = 64 << 20) -> DataFrame:
    """The frame, marked for broadcast if it has at most so many rows and bytes of values."""
    held = frame.limit(rows + 1).agg(F.count("*").alias("n"), F.coalesce(F.sum(F.octet_length(F.to_json(F.struct("*")))), F.lit(0)).alias("b")).first()
    return F.broadcast(frame) if held["n"] <= rows and held["b"] <= max_bytes else frame


def ascii_lower(column):
    """Lower-case A-Z only; other letters stay."""
    return F.translate(column, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
