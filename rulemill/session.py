"""Session helpers: a local session for tests and benches, and scratch tables in the shared folder."""

from __future__ import annotations

import os
import tempfile
import uuid
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession


def local_session(cores: int | str = "*", name: str = "rulemill", memory: str = "8g") -> SparkSession:
    """A session on this machine. Code of this package works with any session as given."""
    return (
        SparkSession.builder.master(f"local[{cores}]").appName(name)
        .config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", memory)
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.warehouse.dir", os.path.join(tempfile.gettempdir(), "rulemill-warehouse"))
        .getOrCreate()
    )


@lru_cache(maxsize=1)
def _temporary() -> str:
    return tempfile.mkdtemp(prefix="rulemill-")


def scratch_path(spark: SparkSession, label: str) -> str:
    """A new path in the folder that spark.checkpoint.dir names; where that is unset, in a temporary one in local mode, and an error on a cluster."""
    named, master = spark.sparkContext.getConf().get("spark.checkpoint.dir"), spark.sparkContext.master
    if not named and not (master == "local" or master.startswith("local[")):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return f"{named.rstrip('/') if named else _temporary()}/{label}-{uuid.uuid4().hex}"


def _folder(spark: SparkSession, path: str):
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    return target, target.getFileSystem(spark._jsc.hadoopConfiguration())


def delete(spark: SparkSession, path: str) -> None:
    """Remove a folder, in whatever store it is."""
    target, store = _folder(spark, path)
    store.delete(target, True)


def bytes_in(spark: SparkSession, path: str) -> int:
    """Bytes of all files in a folder; 0 if there is none."""
    target, store = _folder(spark, path)
    return store.getContentSummary(target).getLength() if store.exists(target) else 0


def _written(df: DataFrame, path: str, partition_by: str | None = None) -> DataFrame:
    writer = df.write.partitionBy(partition_by) if partition_by else df.write
    writer.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def materialise(df: DataFrame, label: str, partition_by: str | None = None) -> DataFrame:
    """Write df to the shared folder and read it back: cuts lineage, survives lost executors."""
    return _written(df, scratch_path(df.sparkSession, label), partition_by)


class Scratch:
    """A folder of intermediate tables that goes when the block ends, also on an error. `written` has the bytes of each label until then."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark, self.path, self.n = spark, scratch_path(spark, label), 0
        self.written: dict[str, int] = {}

    def __enter__(self) -> Scratch:
        return self

    def __exit__(self, *_) -> None:
        delete(self.spark, self.path)

    def keep(self, df: DataFrame, label: str) -> DataFrame:
        """As materialise, inside the folder."""
        self.n += 1
        path = f"{self.path}/{label}-{self.n}"
        table = _written(df, path)
        self.written[label] = self.written.get(label, 0) + bytes_in(self.spark, path)
        return table
