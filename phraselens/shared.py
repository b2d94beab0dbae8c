"""Session settings, and tables written to the folder that all executors share."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows up to which a frame is marked for broadcast; larger ones are joined by shuffle.
BROADCAST_ROWS = 200_000


def session(master: str = "local[*]", shuffle_partitions: int = 8, memory: str = "8g") -> SparkSession:
    """A session for tests and benches on one machine."""
    return (
        SparkSession.builder.master(master)
        .appName("phraselens")
        .config("spark.sql.shuffle.partitions", shuffle_partitions)
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", memory)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a temporary folder where it is unset (one machine)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="phraselens-"))
    return spark.sparkContext._jsc.sc().getCheckpointDir().get().rstrip("/")


class Tables:
    """Written tables under one folder: lineage ends at each, and a lost executor re-reads them."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
        atexit.register(self.close)

    def write(self, frame: DataFrame, name: str, partition_by: list[str] | None = None, group_bytes: int | None = None) -> DataFrame:
        """Write and read back; ``group_bytes`` sets small row groups, for tables read by range."""
        writer = frame.write.mode("overwrite").option("compression", "zstd")
        if group_bytes:
            writer = writer.option("parquet.block.size", group_bytes).option("parquet.page.size", group_bytes // 16)
        (writer.partitionBy(*partition_by) if partition_by else writer).parquet(f"{self.path}/{name}")
        return self.read(name)

    def read(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/{name}")

    def drop(self, name: str) -> None:
        _delete(self.spark, f"{self.path}/{name}")

    def close(self) -> None:
        try:
            _delete(self.spark, self.path)
        except Exception:  # the session may be gone already
            pass


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    if jvm is not None:
        place = jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)


#: Bytes of values up to which a frame is marked for broadcast.
BROADCAST_BYTES = 64 << 20


def broadcast_if_small(frame: DataFrame, rows: int = BROADCAST_ROWS, max_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """The frame, marked for broadcast if it has no more rows and bytes than the bounds."""
    held = frame.limit(rows + 1).agg(F.count("*").alias("n"), F.coalesce(F.sum(F.octet_length(F.to_json(F.struct("*")))), F.lit(0)).alias("b")).first()
    return F.broadcast(frame) if held["n"] <= rows and held["b"] <= max_bytes else frame


#: Documents up to which what they hold is gathered for broadcast; bytes are bounded as elsewhere.
BROADCAST_DOCS = 2_000_000


def per_document(pairs: DataFrame, rows: DataFrame) -> DataFrame:
    """``rows`` joined with ``pairs`` on doc_id, what a document has in ``pairs`` gathered first.

    The rows, by far the larger side, then stay where they are read while that is few enough to
    be broadcast; beyond it both sides are shuffled.
    """
    others = [c for c in pairs.columns if c != "doc_id"]
    held = broadcast_if_small(pairs.groupBy("doc_id").agg(F.collect_list(F.struct(*others)).alias("_held")), BROADCAST_DOCS)
    return rows.join(held, "doc_id").withColumn("_one", F.explode("_held")).select(*rows.columns, "_one.*")


def balanced(frame: DataFrame, key: str) -> DataFrame:
    """The frame, dealt out by a key where its files give fewer tasks than the session has cores:
    one small file would otherwise be mined by one task. Larger inputs are left as they are read."""
    cores = frame.sparkSession.sparkContext.defaultParallelism
    return frame.repartition(cores, key) if frame.rdd.getNumPartitions() < cores else frame
