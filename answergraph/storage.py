"""Tables that cut lineage: Parquet under the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid
from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession


def checkpoint_root(spark: SparkSession) -> str:
    """spark.checkpoint.dir.  Where it is unset, the warehouse on a cluster; a temporary folder only in local mode, where
    there is no other machine."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        local = spark.sparkContext.master.startswith("local")
        root = f"file://{tempfile.gettempdir()}/answergraph-checkpoints" if local else f"{spark.conf.get('spark.sql.warehouse.dir')}/answergraph-checkpoints"
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def file_system(spark: SparkSession, where: str):
    path = spark._jvm.org.apache.hadoop.fs.Path(where)
    return path.getFileSystem(spark._jsc.hadoopConfiguration()), path


def fresh_folder(spark: SparkSession, name: str) -> str:
    """A folder of its own in the shared place; it goes when the session ends, if it was not dropped before."""
    where = f"{checkpoint_root(spark)}/answergraph/{name}-{uuid.uuid4().hex}"
    fs, path = file_system(spark, where)
    fs.deleteOnExit(path)
    return where


def remove(spark: SparkSession, where: str) -> None:
    fs, path = file_system(spark, where)
    fs.delete(path, True)


#: Bytes of files beyond which a written table is not broadcast; in memory it may be forty times as large.
SORTED_BYTES = 1 << 20


def sorting(df: DataFrame) -> DataFrame:
    """A written table for a join: beyond SORTED_BYTES it is sorted, whatever the planner makes of its files' small size.
    Anything else is returned as it is."""
    if (where := getattr(df, "_table_path", None)) is None:
        return df
    fs, path = file_system(df.sparkSession, where)
    return df.hint("merge") if fs.getContentSummary(path).getLength() > SORTED_BYTES else df


class Tables:
    """Intermediate tables of one computation: written and read again, so plans stay small however many rounds a loop
    takes, and lost executors cost no more than their tasks.  (Nested persisted plans would grow with every round.)
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.count, self.root, self.name = spark, 0, None, name

    def _place(self, name: str) -> str:
        if self.root is None:
            self.root = fresh_folder(self.spark, self.name)
        self.count += 1
        return f"{self.root}/{self.count:03d}-{name}"

    def save(self, df: DataFrame, name: str) -> DataFrame:
        where = self._place(name)
        df.write.parquet(where)
        out = self.spark.read.schema(df.schema).parquet(where)
        out._table_path = where
        return out

    def save_all(self, frames: dict[str, DataFrame]) -> dict[str, DataFrame]:
        """Several that do not depend on one another, at the same time."""
        places = {name: self._place(name) for name in frames}
        if len(frames) < 2:
            for name, df in frames.items():
                df.write.parquet(places[name])
        else:
            write = inheritable_thread_target(self.spark)(lambda name: frames[name].write.parquet(places[name]))
            with ThreadPoolExecutor(min(4, len(frames))) as pool:
                list(pool.map(write, frames))
        out = {}
        for name, df in frames.items():
            out[name] = self.spark.read.schema(df.schema).parquet(places[name])
            out[name]._table_path = places[name]
        return out

    def drop(self, *frames: DataFrame) -> None:
        """Removes these tables (of this computation) from the disk; nothing may read them any more."""
        for df in frames:
            if where := getattr(df, "_table_path", None):
                remove(self.spark, where)

    def drop_all(self) -> None:
        if self.root is not None:
            remove(self.spark, self.root)
            self.root = None
