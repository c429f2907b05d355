"""A uniform shuffle into shards of exact size, by built-in functions only.

Rows sit in partitions of known size. How many rows of partition p go to
shard s is drawn first, for all p and s: the matrix of a uniform permutation,
which is hypergeometric given the sizes of partitions and shards. Each
partition is put in random order on its own and dealt out by its row of the
matrix, the rows are exchanged, and each shard is ordered by fresh random
keys. Every assignment of rows to places is equally likely, and shard sizes
are exact (law ``rows``: at most one apart).

Texts are read once; what moves is a digest of a few numbers a row and the
columns of ``carry``. Random keys hang on a row's place in the digest, which
is a written table, so a rerun task draws them anew alike; equal rows have
keys of their own, so copies need no care. The matrix has at most ``most_parts``
rows and is broadcast.

Nulls: a null text has size 1 and checksum 0; null ids are kept. An empty
table gives no rows. Columns not named in ``carry`` are dropped.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .scratch import cut

#: Bits of a fresh key that split a shard into groups ordered on their own.
GROUP_BITS = 10


def _let(value: Column, then: Callable[[Column], Column]) -> Column:
    """``then`` of a value that is computed once."""
    return F.element_at(F.transform(F.array(value), then), 1)


def _uniform(seed: int, *key: Column) -> Column:
    return (F.pmod(F.xxhash64(F.lit(seed), *key), F.lit(1 << 52)).cast("double") + 0.5) / float(1 << 52)


def hypergeometric(total: Column, marked: Column, drawn: Column, u: Column) -> Column:
    """How many of ``drawn`` rows out of ``total`` are ``marked``, by inversion of the uniform ``u``.

    The chances are built from the mode outwards by the ratio of neighbours,
    so nothing cancels at any size, over twelve deviations and twelve places
    on either side; what lies beyond is under the precision of a double.
    """

    def from_bounds(b: Column) -> Column:
        n, k, d = b["n"], b["k"], b["d"]
        none = F.array().cast("array<double>")
        above = F.when(b["hi"] > b["mode"], F.transform(F.sequence(b["mode"].cast("long"), b["hi"].cast("long") - 1), lambda x: x.cast("double"))).otherwise(none)
        below = F.when(b["lo"] < b["mode"], F.transform(F.sequence(b["mode"].cast("long"), b["lo"].cast("long") + 1, F.lit(-1).cast("long")), lambda x: x.cast("double"))).otherwise(none)

        def up(x: Column) -> Column:
            return (k - x) * (d - x) / ((x + 1) * (n - k - d + x + 1))

        def down(x: Column) -> Column:
            return x * (n - k - d + x) / ((k - x + 1) * (d - x + 1))

        def mass(places: Column, ratio: Callable[[Column], Column]) -> Column:
            start = F.struct(F.lit(1.0).alias("w"), F.lit(0.0).alias("sum"))
            step = lambda z, x: _let(z["w"] * ratio(x), lambda w: F.struct(w.alias("w"), (z["sum"] + w).alias("sum")))
            return F.aggregate(places, start, step)["sum"]

        def walk(left: Column, places: Column, ratio: Callable[[Column], Column], by: float) -> Column:
            start = F.struct(F.lit(1.0).alias("w"), left.alias("left"), F.lit(None).cast("double").alias("x"))

            def step(z: Column, x: Column) -> Column:
                return _let(
                    F.struct((z["w"] * ratio(x)).alias("w"), z["left"].alias("left"), z["x"].alias("x")),
                    lambda y: F.struct(y["w"].alias("w"), (y["left"] - y["w"]).alias("left"), F.coalesce(y["x"], F.when(y["left"] < y["w"], x + by)).alias("x")),
                )

            return F.aggregate(places, start, step)

        def choose(t: Column) -> Column:
            risen = walk(t - 1.0, above, up, 1.0)
            return _let(risen, lambda r: F.when(t < 1.0, b["mode"]).otherwise(F.coalesce(r["x"], walk(r["left"], below, down, -1.0)["x"], b["mode"])))

        drawn_x = _let(u * (1.0 + mass(above, up) + mass(below, down)), choose)
        return F.when(b["lo"] >= b["hi"], b["lo"]).otherwise(drawn_x)

    n, k, d = total.cast("double"), marked.cast("double"), drawn.cast("double")
    spread = F.sqrt(F.greatest(d * (k / F.greatest(n, F.lit(1.0))) * (1 - k / F.greatest(n, F.lit(1.0))) * (n - d) / F.greatest(n - 1, F.lit(1.0)), F.lit(0.0)))
    reach = F.ceil(12 * spread).cast("double") + 12
    lo, hi = F.greatest(F.lit(0.0), d + k - n), F.least(d, k)
    mode = F.least(F.greatest(F.floor((d + 1) * (k + 1) / (n + 2)).cast("double"), lo), hi)
    bounds = F.struct(n.alias("n"), k.alias("k"), d.alias("d"), lo.alias("lo"), hi.alias("hi"), mode.alias("mode"), reach.alias("reach"))
    narrowed = _let(bounds, lambda b: F.struct(b["n"].alias("n"), b["k"].alias("k"), b["d"].alias("d"), F.greatest(b["lo"], b["mode"] - b["reach"]).alias("lo"), F.least(b["hi"], b["mode"] + b["reach"]).alias("hi"), b["mode"].alias("mode")))
    return _let(narrowed, from_bounds)


def matrix(counts: DataFrame, shards: int, seed: int) -> DataFrame:
    """(part, n) to (part, ends): running counts of the part's rows by shard. One row is drawn after the other, in one task over the few parts."""
    one = counts.agg(F.array_sort(F.collect_list(F.struct("part", "n"))).alias("parts"), F.coalesce(F.sum("n"), F.lit(0)).cast("double").alias("total"))
    room = F.transform(F.sequence(F.lit(0), F.lit(shards - 1)), lambda s: F.floor(F.col("total") / shards).cast("double") + F.when(s < F.col("total") - F.floor(F.col("total") / shards) * shards, 1.0).otherwise(0.0))

    def deal(state: Column, p: Column) -> Column:
        start = F.struct(state["total"].alias("total"), p["n"].cast("double").alias("left"), F.array().cast("array<double>").alias("xs"))

        def one_shard(a: Column, s: Column) -> Column:
            cap = F.get(state["room"], s)
            x = hypergeometric(a["total"], cap, a["left"], _uniform(seed, p["part"], s))
            return _let(x, lambda v: F.struct((a["total"] - cap).alias("total"), (a["left"] - v).alias("left"), F.concat(a["xs"], F.array(v)).alias("xs")))

        dealt = F.aggregate(F.sequence(F.lit(0), F.lit(shards - 1)), start, one_shard)["xs"]
        return _let(
            dealt,
            lambda xs: F.struct(
                F.zip_with(state["room"], xs, lambda a, b: a - b).alias("room"),
                (state["total"] - p["n"].cast("double")).alias("total"),
                F.concat(state["rows"], F.array(F.struct(p["part"].alias("part"), xs.alias("xs")))).alias("rows"),
            ),
        )

    start = F.struct(room.alias("room"), F.col("total").alias("total"), F.array().cast("array<struct<part:bigint,xs:array<double>>>").alias("rows"))
    drawn = one.select(F.explode(F.aggregate("parts", start, deal)["rows"]).alias("r"))
    ends = F.transform("r.xs", lambda x, i: F.aggregate(F.slice("r.xs", F.lit(1), i + 1), F.lit(0.0), lambda a, y: a + y).cast("long"))
    return drawn.select(F.col("r.part").alias("part"), ends.alias("ends"))


def shard(docs: DataFrame, shards: int = 8, seed: int = 29, carry: tuple[str, ...] = (), most_parts: int = 4096) -> DataFrame:
    """doc_id, size, text_crc32, shard and slot of each row, and the columns of ``carry``."""
    own = ["doc_id", *[c for c in dict.fromkeys(carry) if c != "doc_id"]]
    raw = F.col("text").cast("binary")
    rows = cut(docs.select(*own, (F.coalesce(F.octet_length(raw), F.lit(0)) + 1).cast("long").alias("_size"), F.coalesce(F.crc32(raw), F.lit(0)).cast("long").alias("_crc")), "shard-digest")
    # The number of a row in its sorted partition is its place in the local permutation.
    mixed = rows.coalesce(most_parts).withColumn("_key", F.xxhash64(F.lit(seed), F.monotonically_increasing_id())).sortWithinPartitions("_key")
    mixed = mixed.withColumn("_at", F.monotonically_increasing_id()).drop("_key")
    mixed = cut(mixed.select("*", F.shiftright("_at", 33).alias("_part"), F.col("_at").bitwiseAND(F.lit((1 << 33) - 1)).alias("_place")), "shard-order")
    drawn = cut(matrix(mixed.groupBy(F.col("_part").alias("part")).agg(F.count("*").alias("n")), shards, seed + 1), "shard-matrix")
    dealt = mixed.join(F.broadcast(drawn), F.col("_part") == F.col("part"))
    dealt = dealt.withColumn("_shard", F.size(F.filter("ends", lambda e: e <= F.col("_place")))).withColumn("_fresh", F.xxhash64(F.lit(seed + 2), F.col("_at")))
    dealt = dealt.withColumn("_group", F.shiftright("_fresh", 64 - GROUP_BITS)).drop("ends", "part")
    groups = cut(dealt.groupBy("_shard", "_group").agg(F.count("*").alias("n")), "shard-groups")
    before = Window.partitionBy("_shard").orderBy("_group").rowsBetween(Window.unboundedPreceding, -1)
    groups = groups.select(F.col("_shard").alias("s"), F.col("_group").alias("g"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("_before"))
    # At most shards * 2 ** GROUP_BITS rows.
    placed = dealt.join(F.broadcast(groups), (F.col("_shard") == F.col("s")) & (F.col("_group") == F.col("g")))
    order = F.row_number().over(Window.partitionBy("_shard", "_group").orderBy("_fresh", "_at"))
    return placed.withColumn("slot", (F.col("_before") + order - 1).cast("long")).select(
        *own, F.col("_size").alias("size"), F.col("_crc").alias("text_crc32"), F.col("_shard").cast("int").alias("shard"), "slot"
    )


def law_rows(docs: DataFrame, **options) -> DataFrame:
    """The shard table of the law ``rows``."""
    out = shard(docs, **options)
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op4_sharding(spark, sf_dir: str) -> DataFrame:
    return law_rows(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
