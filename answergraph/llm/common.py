"""Scratch tables in the shared folder, worker-side caches and Arrow helpers."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def checkpoint_root(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir.  Where it is unset, the warehouse on a cluster; a temporary
    folder only in local mode, where there is no other machine."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        local = spark.sparkContext.master.startswith("local")
        root = f"file://{tempfile.gettempdir()}/answergraph-checkpoints" if local else f"{spark.conf.get('spark.sql.warehouse.dir')}/answergraph-checkpoints"
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


class Scratch:
    """Parquet tables under the shared folder: they cut lineage, outlive lost executors and can be dropped early."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{checkpoint_root(spark)}/answergraph/{name}-{uuid.uuid4().hex}"
        self._count = 0
        fs, path = self._fs(self.root)
        fs.deleteOnExit(path)

    def _fs(self, where: str):
        path = self.spark._jvm.org.apache.hadoop.fs.Path(where)
        return path.getFileSystem(self.spark._jsc.hadoopConfiguration()), path

    def path(self, name: str) -> str:
        self._count += 1
        return f"{self.root}/{self._count:03d}-{name}"

    def save(self, df: DataFrame, name: str, codec: str = "zstd") -> DataFrame:
        where, schema = self.path(name), df.schema
        # row groups are held in memory until they are full, one for each running task
        df.write.option("compression", codec).option("parquet.block.size", 32 << 20).parquet(where)
        out = self.spark.read.schema(schema).parquet(where)
        out._scratch_path = where
        return out

    def tidy(self) -> None:
        """Lets Spark's cleaner remove the shuffle files of steps whose tables are written: they go when the driver's
        garbage is collected, which a quiet driver may put off until the disks are full."""
        self.spark._jvm.System.gc()

    def drop(self, *frames: DataFrame) -> None:
        for frame in frames:
            where = getattr(frame, "_scratch_path", None)
            if where:
                fs, path = self._fs(where)
                fs.delete(path, True)


def worker_cache(key: str, make):
    """One object per Python worker process, however often the function that asks is unpickled."""
    import builtins

    kept = builtins.__dict__.setdefault("_answergraph_worker_cache", {})
    if key not in kept:
        kept[key] = make()
    return kept[key]


def parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def fit_columns(df: DataFrame, types: dict[str, str]) -> DataFrame:
    """The named columns alone, cast; a missing one is null.  Extra columns, whatever their names, are left behind."""
    have = {c.lower(): c for c in df.columns}
    return df.select(*[
        (F.col(f"`{have[c]}`") if c in have else F.lit(None)).cast(t).alias(c) for c, t in types.items()
    ])


def free_name(df: DataFrame, name: str) -> str:
    """The name, with underscores behind it until no column has it in any case."""
    have = {c.lower() for c in df.columns}
    while name.lower() in have:
        name += "_"
    return name
