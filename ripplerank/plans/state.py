"""Cutting the plans of iterative queries.

A state table is written to the folder that all executors share and read
back, so plans stay short and a lost executor costs a reread of files.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

_made: list[tuple[SparkSession, str]] = []


def folder(spark: SparkSession) -> str:
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:  # as in tests
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="ranks-"))
        named = spark.sparkContext.getCheckpointDir()
    return named.rstrip("/")


def cut(df: DataFrame, name: str = "state", **options: str) -> DataFrame:
    """df written to the shared folder and read back; ``options`` are the writer's."""
    spark = df.sparkSession
    path = f"{folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.options(**options).parquet(path)
    _made.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def cut_with(df: DataFrame, name: str, **seen: Column) -> tuple[DataFrame, dict]:
    """``cut``, and aggregates of the rows that the same write observes."""
    watch = Observation()
    cut_off = cut(df.observe(watch, *[c.alias(n) for n, c in seen.items()]), name)
    return cut_off, watch.get


def path_of(df: DataFrame) -> str:
    return df.inputFiles()[0].rsplit("/", 1)[0]


def table_bytes(df: DataFrame) -> int:
    """Bytes of the files of a written table."""
    files = df.inputFiles()
    if not files:
        return 0
    spark = df.sparkSession
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    total = 0
    for d in {f.rsplit("/", 1)[0] for f in files}:
        at = jvm.org.apache.hadoop.fs.Path(d)
        total += at.getFileSystem(conf).getContentSummary(at).getLength()
    return int(total)


def file_bytes(df: DataFrame) -> int:
    """Bytes of the files that df reads, whatever else their folders hold."""
    jvm, conf = df.sparkSession.sparkContext._jvm, df.sparkSession.sparkContext._jsc.hadoopConfiguration()
    paths = [jvm.org.apache.hadoop.fs.Path(f) for f in df.inputFiles()]
    return int(sum(p.getFileSystem(conf).getFileStatus(p).getLen() for p in paths))


def size_checked(df: DataFrame, most_bytes: int = 32 << 20) -> DataFrame:
    """A written table with a broadcast hint if its files are small; else as it is."""
    return F.broadcast(df) if table_bytes(df) <= most_bytes else df


def rows_checked(df: DataFrame, most_rows: int = 300_000) -> DataFrame:
    """A written table of a few numbers a row with a broadcast hint if its rows are few (some 100 bytes each where they are hashed); else as it is."""
    return F.broadcast(df) if df.count() <= most_rows else df


def clear(mark: int = 0) -> None:
    while len(_made) > mark:
        spark, path = _made.pop()
        try:
            at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
        except Exception:  # the session has ended
            return


atexit.register(clear)
