"""Moving many small facts about words between machines in few bytes.

A map over slices of documents packs what it has for one shard of the hash
space into one binary value: plain arrays end to end, a few bytes a fact
instead of a row each. Within a slice equal hashes are merged first, so that
a hash which a third of all documents share is sent once per slice.
"""

from __future__ import annotations

import struct

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .words import mix

#: Documents of a slice; places within it fit 16 bits.
SLICE = 2048
#: Most bytes of text in a slice, unless one document has more.
SLICE_BYTES = 8 << 20
#: Bytes of input text that give one shard.
SHARD_BYTES = 12 << 20
#: Largest table, as written, that is broadcast to meet the documents.
SMALL_BYTES = 48 << 20


def pack(*arrays: np.ndarray) -> bytes:
    return struct.pack(f"<{len(arrays)}Q", *[a.nbytes for a in arrays]) + b"".join(a.tobytes() for a in arrays)


def unpack(blob: bytes, *kinds: str) -> list[np.ndarray]:
    sizes = struct.unpack_from(f"<{len(kinds)}Q", blob)
    at, out = 8 * len(kinds), []
    for n, kind in zip(sizes, kinds, strict=True):
        out.append(np.frombuffer(blob, kind, n // np.dtype(kind).itemsize, at))
        at += n
    return out


def slices(batches, text_at: int):
    """Batches cut to slices of bounded rows and bytes."""
    for b in batches:
        lo = 0
        while lo < b.num_rows:
            hi = min(b.num_rows, lo + SLICE)
            while hi - lo > 1 and b.column(text_at).slice(lo, hi - lo).nbytes > SLICE_BYTES:
                hi = lo + (hi - lo) // 2
            yield b.slice(lo, hi - lo)
            lo = hi


def columns(names: list[str]) -> list[Column]:
    """Columns by name, whatever characters the names have."""
    return [F.col("`" + n.replace("`", "``") + "`") for n in names]


def size_of(df: DataFrame) -> int:
    """Bytes of a frame with a column text, as the optimizer expects, but no more than its tables have; counted, if it knows nothing of one."""
    plan = df._jdf.queryExecution().optimizedPlan()
    leaves = plan.collectLeaves()
    sizes = [int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size())]
    if max(sizes, default=0) < 1 << 60:
        return min(sum(sizes), int(str(plan.stats().sizeInBytes())))  # a join is taken for a product
    return df.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0)).cast("long")).first()[0]


def shards_for(docs: DataFrame) -> int:
    least = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return int(min(1 << 20, max(least, size_of(docs) // SHARD_BYTES)))


def bytes_at(df: DataFrame) -> int:
    """Bytes of the files of a table just read back."""
    spark = df.sparkSession
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    folders = {f.rsplit("/", 1)[0] for f in df.inputFiles()}
    return sum(jvm.org.apache.hadoop.fs.Path(f).getFileSystem(conf).getContentSummary(jvm.org.apache.hadoop.fs.Path(f)).getLength() for f in folders)


def meet(docs: DataFrame, facts: DataFrame, on: list[tuple[str, str]], how: str) -> DataFrame:
    """docs joined with a written table of facts: broadcast if that is small, else by a shuffle."""
    side = F.broadcast(facts) if bytes_at(facts) <= SMALL_BYTES else facts
    test = None
    for a, b in on:
        one = docs[a].eqNullSafe(facts[b])
        test = one if test is None else test & one
    return docs.join(side, test, how)


def collect_garbage(df: DataFrame) -> None:
    """Lets go of shuffle files that no frame needs any more."""
    import gc

    gc.collect()
    df.sparkSession.sparkContext._jvm.System.gc()


def name_of(keys: np.ndarray, ids: np.ndarray) -> int:
    """A name of a slice by its rows, in order: a rerun task gives it again."""
    x = mix(keys.view(np.uint64) ^ mix(ids.view(np.uint64) + np.arange(len(ids), dtype=np.uint64)))
    return int(mix(x.sum(keepdims=True) + np.uint64(len(ids)))[0] >> np.uint64(1))


def by_first(order: np.ndarray, *keys: np.ndarray) -> np.ndarray:
    """Where, in sorted order, a new combination of keys starts."""
    edge = np.ones(len(order), bool)
    if len(order) > 1:
        same = np.ones(len(order) - 1, bool)
        for k in keys:
            s = k[order]
            same &= s[1:] == s[:-1]
        edge[1:] = ~same
    return edge
