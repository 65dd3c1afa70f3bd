"""Stored tables between the rounds of an evaluation."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir, or a local one where it is unset on a local master."""
    where = spark.sparkContext.getConf().get("spark.checkpoint.dir") or os.environ.get("XMLVIEW_SHARED_DIR")
    if not where:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        where = os.environ["XMLVIEW_SHARED_DIR"] = tempfile.mkdtemp(prefix="xmlview-")
    return where


def stored(df: DataFrame, home: str | None = None) -> DataFrame:
    """The same rows as a Parquet table in the shared folder: a short plan with statistics, which survives lost executors. home: the folder, see Store."""
    where = f"{home or shared_folder(df.sparkSession)}/stored-{uuid.uuid4().hex}"
    df.write.parquet(where)
    out = df.sparkSession.read.schema(df.schema).parquet(where)
    out._folder = where
    return out


def unioned(frames: list[DataFrame]) -> DataFrame:
    """All rows of the frames, in pairs, so that no plan is analysed as often as there are frames."""
    while len(frames) > 1:
        frames = [a.unionAll(b[0]) if b else a for a, *b in (frames[i : i + 2] for i in range(0, len(frames), 2))]
    return frames[0]


def together(frames: list[DataFrame], columns: list[str]) -> DataFrame:
    """These columns of all frames; what is stored is one scan, however many tables it is."""
    there = [f for f in frames if hasattr(f, "_folder")]
    scans = [there[0].sparkSession.read.schema(there[0].select(*columns).schema).parquet(*(f._folder for f in there))] if there else []
    return unioned([f.select(*columns) for f in frames if not hasattr(f, "_folder")] + scans)


def collect_garbage(spark: SparkSession) -> None:
    """Have the driver drop the plans, broadcasts and shuffle files of what is done.

    Else they stay until its heap is full: an evaluation holds little at a time, but makes plans all the time.
    """
    spark._jvm.System.gc()


class Store:
    """A folder of stored tables that belong together, and go together."""

    def __init__(self, spark: SparkSession):
        self.spark, self.folder = spark, f"{shared_folder(spark)}/run-{uuid.uuid4().hex}"

    def put(self, df: DataFrame) -> DataFrame:
        return stored(df, self.folder)

    def counted(self, df: DataFrame) -> tuple[DataFrame, int]:
        """The stored table and its number of rows, which the write itself counts."""
        seen = Observation()
        out = stored(df.observe(seen, F.count(F.lit(1)).alias("n")), self.folder)
        return out, int(seen.get["n"])

    def drop(self) -> None:
        """Delete the tables; nothing that reads them may be run after that."""
        jvm = self.spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(self.folder)
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)
