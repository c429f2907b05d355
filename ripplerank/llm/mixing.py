"""Mixing sources to target weights by weighted sampling without replacement.

Every document draws an exponential key divided by its quality weight: the
order of the keys within a source is a weighted sample without replacement.
A source whose target is c times its size and a rest is read c whole times
(epochs), and the rest is a prefix of that order, cut after the document with
which the running word count comes nearest the rest.

Nothing is ever sorted over a whole source. Keys map monotonically to
``cells`` of near equal size; sizes are summed per source and cell first, a
running sum over those sums finds the one cell in which the rest ends, and
only the rows of that cell are ordered, to find the last document taken. The
final pass compares each row with its source's plan and shuffles nothing.

Nulls: a null text has size 0; a null source is a source of its own, last in
order; null ids sort first. Rows alike in id, text and source tie and are
taken or left together. An empty table gives no rows. Extra columns pass
through and clash with nothing, as rows are carried as one value; ``mix``
replaces columns of its own four names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .exchange import columns
from .scratch import cut

WORDS = r"[^\x20\x09-\x0D]+"
#: Marks of debris that lower a document's quality weight.
DEBRIS = "*$%&#|!{}<>\\"
DIGITS = "0123456789"
#: Characters a word, with its space, of ordinary prose; outside, the weight is halved.
SHORT, LONG = 3, 15
#: Most sources whose plan is broadcast; with more, the plan is joined by a shuffle.
MOST_SOURCES = 200_000
CELLS = 4096


def size_of(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORDS)), F.lit(0)).cast("long")


def clean_weight(text: Column) -> Column:
    """1 for clean prose; lower with the shares of debris and of digits, halved where words are unusually short or long."""
    said = F.coalesce(text, F.lit(""))
    n, words = F.length(said), F.greatest(size_of(text), F.lit(1))
    junk, digits = n - F.length(F.translate(said, DEBRIS, "")), n - F.length(F.translate(said, DIGITS, ""))
    plain = F.when((n >= SHORT * words) & (n <= LONG * words), 1.0).otherwise(0.5)
    return plain / (1.0 + (10.0 * junk + 4.0 * digits) / F.greatest(n, F.lit(1)))


def key_of(doc_id: Column, text: Column, weight: Column, seed: int) -> Column:
    """The exponential key over the weight, from an md5 that any SQL engine computes alike."""
    said = F.concat_ws(":", F.lit(str(seed)), F.coalesce(doc_id.cast("string"), F.lit("")), F.md5(F.coalesce(text, F.lit("")).cast("binary")))
    u = (F.conv(F.substring(F.md5(said.cast("binary")), 1, 12), 16, 10).cast("double") + 0.5) / float(16**12)
    return -F.log(u) / F.greatest(F.coalesce(weight, F.lit(1.0)).cast("double"), F.lit(1e-9))


def targets(sizes: DataFrame, weights: tuple[float, ...] = (3, 1, 2), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(source, source_size) with target: weights repeat over the sources by code point, null last.

    Resharing the excess of capped sources until none is left means one level
    for all: target = min(cap, level * weight). The level is found over the
    sources in order of cap over weight, as the capped ones come first. One
    row per source, so these single-task windows are as small as that list.
    """
    code = F.hex(F.encode(F.col("source"), "UTF-8"))
    rank = F.row_number().over(Window.orderBy(code.asc_nulls_last())) - 1
    pick = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(rank, F.lit(len(weights))) + 1).cast("int"))
    before = Window.orderBy("ratio", code.asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    every = Window.partitionBy()
    level = (F.col("total") - F.col("fixed")) / F.col("free")
    return (
        sizes.withColumn("w", pick)
        .withColumn("most", F.col("source_size") * cap)
        .withColumn("ratio", F.col("most") / F.col("w"))
        .withColumn("total", F.sum("source_size").over(every) * share)
        .withColumn("fixed", F.coalesce(F.sum("most").over(before), F.lit(0.0)))
        .withColumn("free", F.sum("w").over(every) - F.coalesce(F.sum("w").over(before), F.lit(0.0)))
        .withColumn("level", F.max(F.when(level <= F.col("ratio"), level)).over(every))
        .withColumn("target", F.when(F.col("level").isNull(), F.col("most")).otherwise(F.least(F.col("most"), F.col("level") * F.col("w"))))
        .select("source", "source_size", "target")
    )


def digest(docs: DataFrame, weight: Column | None = None, seed: int = 17) -> DataFrame:
    """What the plan needs of a document, without its text."""
    w = clean_weight(F.col("text")) if weight is None else weight
    return docs.select("doc_id", "source", size_of(F.col("text")).alias("mix_size"), key_of(F.col("doc_id"), F.col("text"), w, seed).alias("mix_key"))


def _cell(cells: int) -> Column:
    return F.least(F.floor((1 - F.exp(-F.col("mix_key"))) * cells), F.lit(cells - 1)).cast("int")


def _place() -> Column:
    return F.struct(F.col("mix_key").alias("k"), F.coalesce("doc_id", F.lit(-(2**63))).alias("d"), F.col("mix_size").alias("s"))


def plan(rows: DataFrame, weights: tuple[float, ...] = (3, 1, 2), share: float = 1.5, cap: float = 2.0, cells: int = CELLS) -> DataFrame:
    """Per source: mix_source, source_size, target, epochs, end_cell and the place of the last document taken in it."""
    sums = rows.groupBy("source", _cell(cells).alias("cell")).agg(F.sum("mix_size").alias("cell_size"))
    goal = targets(sums.groupBy("source").agg(F.sum("cell_size").alias("source_size")), weights, share, cap)
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    goal = goal.withColumn("epochs", whole).withColumn("rest", F.col("target") - F.col("epochs") * F.col("source_size"))
    goal = goal.withColumnRenamed("source", "mix_source")
    running = Window.partitionBy("source").orderBy("cell").rowsBetween(Window.unboundedPreceding, 0)
    ends = (
        sums.withColumn("upto", F.sum("cell_size").over(running))
        .join(goal, F.col("source").eqNullSafe(F.col("mix_source")))
        .withColumn("before", F.col("upto") - F.col("cell_size"))
        .filter((F.col("before") <= F.col("rest")) & (F.col("upto") > F.col("rest")))
        .select(F.col("source").alias("end_source"), F.col("cell").alias("end_cell"), "before")
    )
    goal = cut(goal.join(ends, F.col("mix_source").eqNullSafe(F.col("end_source")), "left").drop("end_source"), "mix-goal")
    goal = F.broadcast(goal) if goal.count() <= MOST_SOURCES else goal
    order = Window.partitionBy("mix_source").orderBy("mix_key", "doc_id", "mix_size").rowsBetween(Window.unboundedPreceding, 0)
    last = (
        rows.join(goal, F.col("source").eqNullSafe(F.col("mix_source")) & (_cell(cells) == F.col("end_cell")))
        .withColumn("upto", F.col("before") + F.sum("mix_size").over(order))
        .filter(F.col("upto") - F.col("mix_size") / 2.0 < F.col("rest"))
        .groupBy(F.col("mix_source").alias("last_source"))
        .agg(F.max(_place()).alias("last"))
    )
    return goal.join(last, F.col("mix_source").eqNullSafe(F.col("last_source")), "left").select("mix_source", "source_size", "target", "epochs", F.when(F.col("rest") > 0, F.coalesce("end_cell", F.lit(cells))).otherwise(-1).alias("end_cell"), "last")


def apply(rows: DataFrame, planned: DataFrame, cells: int = CELLS) -> DataFrame:
    """rows with mix_source_size, mix_target and mix_copies: the times the mix reads the document."""
    planned = cut(planned, "mix-plan").withColumnsRenamed({"source_size": "mix_source_size", "target": "mix_target", "epochs": "mix_epochs", "end_cell": "mix_end_cell", "last": "mix_last"})
    planned = F.broadcast(planned) if planned.count() <= MOST_SOURCES else planned
    extra = (_cell(cells) < F.col("mix_end_cell")) | ((_cell(cells) == F.col("mix_end_cell")) & F.coalesce(_place() <= F.col("mix_last"), F.lit(False)))
    return rows.join(planned, F.col("source").eqNullSafe(F.col("mix_source"))).withColumn("mix_copies", F.col("mix_epochs") + extra.cast("long")).drop("mix_source", "mix_epochs", "mix_end_cell", "mix_last")


OWN = ("mix_size", "mix_source_size", "mix_target", "mix_copies")


def _mixed(docs: DataFrame, weight: Column | None, weights: tuple[float, ...], share: float, cap: float, seed: int) -> DataFrame:
    """The row as mix_row, and the columns of OWN."""
    w = clean_weight(F.col("text")) if weight is None else weight
    planned = plan(cut(digest(docs, w, seed), "mix-digest"), weights, share, cap)
    whole = F.struct(*columns(docs.columns))
    rows = docs.select(whole.alias("mix_row"), "doc_id", "source", size_of(F.col("text")).alias("mix_size"), key_of(F.col("doc_id"), F.col("text"), w, seed).alias("mix_key"))
    return apply(rows, planned).select("mix_row", *OWN)


def mix(docs: DataFrame, weight: Column | None = None, weights: tuple[float, ...] = (3, 1, 2), share: float = 1.5, cap: float = 2.0, seed: int = 17) -> DataFrame:
    """docs with mix_size, mix_source_size, mix_target and mix_copies."""
    out = _mixed(docs, weight, weights, share, cap, seed)
    return out.select(*[F.col("mix_row").getField(c).alias(c) for c in docs.columns if c not in OWN], *OWN)


def mixed(docs: DataFrame, weight: Column | None = None, weights: tuple[float, ...] = (3, 1, 2), share: float = 1.5, cap: float = 2.0, seed: int = 17) -> DataFrame:
    """The mix itself: each document as often as it is read, in the columns of docs."""
    out = _mixed(docs, weight, weights, share, cap, seed).filter(F.col("mix_copies") > 0)
    return out.select("mix_row", F.explode(F.sequence(F.lit(1), F.col("mix_copies").cast("int")))).select(*[F.col("mix_row").getField(c).alias(c) for c in docs.columns])


def op3_mixing(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source")
    rows = cut(digest(docs), "mix-digest")
    out = apply(rows, plan(rows))
    return out.select("doc_id", F.col("mix_size").alias("size"), F.col("mix_source_size").alias("source_size"), F.col("mix_target").alias("target"), (F.col("mix_copies") * F.col("mix_size")).alias("taken"))


#: Plain sorting over whole sources, for comparison on small tables.
OP3_SQL = r"""
WITH d AS (
  SELECT doc_id, source, text, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         length(coalesce(text, '')) AS n, length(coalesce(text, '')) - length(translate(coalesce(text, ''), '*$%&#|!{}<>\', '')) AS junk,
         length(coalesce(text, '')) - length(translate(coalesce(text, ''), '0123456789', '')) AS digits
  FROM documents),
k AS (
  SELECT *, -ln((('0x' || substr(md5('17:' || coalesce(doc_id::VARCHAR, '') || ':' || md5(coalesce(text, ''))), 1, 12))::BIGINT::DOUBLE + 0.5) / 281474976710656.0)
            / ((CASE WHEN n >= 3 * greatest(size, 1) AND n <= 15 * greatest(size, 1) THEN 1.0::DOUBLE ELSE 0.5::DOUBLE END) / (1.0::DOUBLE + (10.0::DOUBLE * junk + 4.0::DOUBLE * digits) / greatest(n, 1))) AS key
  FROM d),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (
  SELECT *, 2.0::DOUBLE * source_size AS most,
         [3.0, 1.0, 2.0][((row_number() OVER (ORDER BY encode(source) NULLS LAST) - 1) % 3 + 1)::INT]::DOUBLE AS w
  FROM s),
f AS (
  SELECT *, sum(source_size) OVER () * 1.5::DOUBLE AS total,
         coalesce(sum(most) OVER (ORDER BY most / w, encode(source) NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS fixed,
         sum(w) OVER () - coalesce(sum(w) OVER (ORDER BY most / w, encode(source) NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS free
  FROM w),
l AS (SELECT *, max(CASE WHEN (total - fixed) / free <= most / w THEN (total - fixed) / free END) OVER () AS level FROM f),
t AS (SELECT source, source_size, CASE WHEN level IS NULL THEN most ELSE least(most, level * w) END AS target FROM l),
p AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END AS epochs FROM t),
r AS (
  SELECT k.*, source_size, target, epochs, target - epochs * source_size AS rest,
         sum(size) OVER (PARTITION BY k.source ORDER BY key, doc_id NULLS FIRST, size ROWS UNBOUNDED PRECEDING) AS upto
  FROM k JOIN p ON k.source IS NOT DISTINCT FROM p.source)
SELECT doc_id, size, source_size, target,
       (size * (epochs + CASE WHEN upto - size / 2.0 < rest THEN 1 ELSE 0 END))::BIGINT AS taken
FROM r
"""
