"""Tables in the folder that driver and executors share: those of the library's plans, and their end."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..plans.state import cut, folder

__all__ = ["cut", "drop", "folder"]


def drop(df: DataFrame) -> None:
    """Deletes the files of a frame that ``cut`` gave and nothing reads any more."""
    folders = {f.rsplit("/", 1)[0] for f in df.inputFiles()}
    jvm, conf = df.sparkSession.sparkContext._jvm, df.sparkSession.sparkContext._jsc.hadoopConfiguration()
    for f in folders:
        at = jvm.org.apache.hadoop.fs.Path(f)
        at.getFileSystem(conf).delete(at, True)
