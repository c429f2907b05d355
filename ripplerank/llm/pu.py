"""Quality classifier by positive-unlabelled learning.

Trusted positives are labelled good; all other text is unlabelled, a mixture
of good and bad in which the share of good text, the class prior, is
estimated: a first model tells positives from unlabelled text, and where it
is surest that a text is positive, the ratio of unlabelled to positive texts
is the prior. The second model minimises the non-negative unbiased risk: the
risk of positives, and of unlabelled text less the part that positives
account for; that difference is not let fall below zero. Labels of bad
text are never used: all text without a trusted label is unlabelled.

A text is described by shares of byte classes and by its words: lengths,
repetition of words, of neighbours and of three-word runs. Each description
is cut at quantiles into steps, so the model is a sum of step functions. The
quantiles are counted over all documents outside the held-out fold, the class
prior over all unlabelled ones of them, from one written table of descriptions; only the weights are
fitted on a sample, of at most ``MOST_POSITIVE`` labelled and
``MOST_UNLABELLED`` other rows. Every row is scored, whole.

Nulls: a null text is scored as an empty one; null ids are scored but never
learnt from. With no positive rows every score is the prior, 0.5.
Extra columns pass through.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import labelled
from . import words as tw
from .scratch import cut, drop

MOST_POSITIVE = 10_000
MOST_UNLABELLED = 20_000
THRESHOLD = 0.3
STEPS = 6
#: Shares of documents below the cuts of a description.
SHARES = [*np.linspace(0, 1, STEPS + 1)[1:-1], 0.005, 0.02, 0.98, 0.995]
#: Bits of a float that its bin leaves out: bins are a thousandth of their values wide.
_LOW_BITS = 13


def _class(chars: str) -> np.ndarray:
    out = np.zeros(256, np.uint8)
    out[list(chars.encode())] = 1
    return out


def _between(lo: int, hi: int) -> np.ndarray:
    out = np.zeros(256, np.uint8)
    out[lo:hi] = 1
    return out


CLASSES = [_between(65, 91), _between(97, 123), _between(48, 58), _between(128, 256), _class("\n"), _class(" \t\r\f\v"), _class(".,;:'\"()-?"), _class("!"), _class("*$%&#@^~=+_"), _class("|<>{}[]\\/")]
N_FEATURES = len(CLASSES) + 9


def describe(texts: pa.Array) -> np.ndarray:
    """A row of N_FEATURES numbers for each text."""
    data, offsets = tw.raw(texts)
    size = np.diff(offsets)
    n = len(size)
    out = np.zeros((n, N_FEATURES), np.float32)
    some = np.flatnonzero(size > 0)
    w = tw.split(texts, tw.SPACED, lower=False)
    counts = w.counts
    if len(some):
        for c, table in enumerate(CLASSES):
            out[some, c] = np.add.reduceat(table[data], offsets[some], dtype=np.int64) / size[some]
    base = len(CLASSES)
    has = np.flatnonzero(counts > 0)
    if len(has):
        at, per = w.first[has], counts[has]
        length = (w.end - w.start).astype(np.float64)
        mean = np.add.reduceat(length, at) / per
        square = np.add.reduceat(length * length, at) / per
        doc = w.doc
        tail = w.data[w.end - 1]
        odd = ~(tw.ALNUM[tail] | ((tail >= 65) & (tail < 91)))
        same = np.zeros(len(doc), bool)
        same[1:] = (w.hash[1:] == w.hash[:-1]) & (doc[1:] == doc[:-1])
        order = np.lexsort((w.hash, doc))
        again = np.zeros(len(doc), bool)
        again[1:] = (w.hash[order][1:] == w.hash[order][:-1]) & (doc[order][1:] == doc[order][:-1])
        out[has, base] = np.log1p(per)
        out[has, base + 1] = mean
        out[has, base + 2] = np.sqrt(np.maximum(square - mean * mean, 0))
        out[has, base + 3] = np.maximum.reduceat(length, at)
        out[has, base + 4] = np.add.reduceat(odd.astype(np.int64), at) / per
        out[has, base + 5] = np.add.reduceat(same.astype(np.int64), at) / per
        out[has, base + 6] = np.bincount(doc[order][again], minlength=n)[has] / np.sqrt(per)
        runs = tw.whole(w, 3)
        if len(runs):
            g, d = tw.grams(w.hash, 3)[runs], doc[runs]
            o = np.lexsort((g, d))
            twice = (g[o][1:] == g[o][:-1]) & (d[o][1:] == d[o][:-1])
            out[:, base + 7] = np.bincount(d[o][1:][twice], minlength=n) / np.maximum(counts, 1)
        lines = np.add.reduceat((data == 10).astype(np.int64), offsets[some]) if len(some) else np.zeros(0)
        out[some, base + 8] = np.log1p(counts[some] / (lines + 1.0))
    return out


class Steps:
    """Descriptions as indicators of the steps between cuts."""

    def __init__(self, cuts: list[np.ndarray]):
        self.cuts = cuts
        self.width = sum(len(c) + 1 for c in self.cuts)

    def __call__(self, x: np.ndarray) -> np.ndarray:
        """Positions of the steps, one per description."""
        out, base = np.empty(x.shape, np.int32), 0
        for j, c in enumerate(self.cuts):
            out[:, j] = base + np.searchsorted(c, x[:, j], side="left")
            base += len(c) + 1
        return out


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def _fit(steps: np.ndarray, width: int, gradient, rounds: int, rate: float = 0.02, decay: float = 1e-3) -> tuple[np.ndarray, float]:
    """Adam on sums of step weights; ``gradient`` maps scores to the risk's slope in each."""
    n, k = steps.shape
    flat = steps.ravel()
    p, m, v = np.zeros(width + 1), np.zeros(width + 1), np.zeros(width + 1)
    for t in range(1, rounds + 1):
        slope = gradient(p[steps].sum(axis=1) + p[width])
        g = np.bincount(flat, np.repeat(slope, k), minlength=width + 1)
        g[width] = slope.sum()
        g[:width] += decay * p[:width] / k
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        p -= rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return p[:width], float(p[width])


def class_prior(pos: np.ndarray, reaching) -> float:
    """Least ratio of unlabelled to positive texts among the surest, over cuts that leave 3 in 10 positives or more.

    ``reaching`` maps cuts to the share of unlabelled texts with at least that score.
    """
    cuts = np.quantile(pos, np.linspace(0.0, 0.7, 36))
    p = np.array([(pos >= c).mean() for c in cuts])
    return float(np.clip(np.min(reaching(cuts) / p), 0.05, 0.99))


class Model:
    def __init__(self, steps: Steps | None, weights: np.ndarray, bias: float, prior: float):
        self.steps, self.weights, self.bias, self.prior = steps, weights, bias, prior

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.steps is None:
            return np.full(len(x), self.prior)
        return _sigmoid(self.weights[self.steps(x)].sum(axis=1) + self.bias)


def tell_apart(steps: Steps, pos: np.ndarray, unl: np.ndarray, halves: tuple[np.ndarray, np.ndarray], rounds: int = 300) -> list[tuple[np.ndarray, float]]:
    """Two models that tell positive from unlabelled texts, each fitted on the rows of one half."""
    out = []
    for half in (0, 1):
        a, b = pos[halves[0] == half], unl[halves[1] == half]
        of_pos = np.arange(len(a) + len(b)) < len(a)
        n1, n0 = max(1, len(a)), max(1, len(b))

        def plain(z: np.ndarray, of_pos=of_pos, n1=n1, n0=n0) -> np.ndarray:
            return np.where(of_pos, (_sigmoid(z) - 1) / (2 * n1), _sigmoid(z) / (2 * n0))

        out.append(_fit(np.concatenate([a, b]), steps.width, plain, rounds))
    return out


def other_half(models: list[tuple[np.ndarray, float]], steps: np.ndarray, half: np.ndarray) -> np.ndarray:
    """Scores by the model of the half that a row is not in: on its own rows a model sees less overlap than there is."""
    z = np.empty(len(steps))
    for side in (0, 1):
        w, c = models[1 - side]
        z[half == side] = w[steps[half == side]].sum(axis=1) + c
    return z


def least_risk(steps: Steps, pos: np.ndarray, unl: np.ndarray, prior: float, rounds: int = 600) -> Model:
    """The model of least non-negative risk for the steps of positive and unlabelled texts."""
    a, b = slice(0, len(pos)), slice(len(pos), len(pos) + len(unl))

    def nonnegative(z: np.ndarray) -> np.ndarray:
        # The loss is the sigmoid, which is bounded: one sure mistake cannot outweigh the rest.
        s = _sigmoid(z)
        slope = s * (1 - s)
        left = s[b].mean() - prior * s[a].mean()
        sign = 1.0 if left >= 0 else -1.0  # below zero the step goes back up
        out = np.empty(len(z))
        out[b] = sign * slope[b] / len(unl)
        out[a] = -((prior if left >= 0 else 0.0) + sign * prior) * slope[a] / len(pos)
        return out

    w, c = _fit(np.concatenate([pos, unl]), steps.width, nonnegative, rounds)
    return Model(steps, w, c, prior)


def _matrix(x: pa.Array) -> np.ndarray:
    return np.asarray(x.flatten(), np.float32).reshape(-1, N_FEATURES)


def _described(batches):
    for b in batches:
        for at in range(0, b.num_rows, 512):
            part = b.slice(at, 512)
            x = describe(part.column(0))
            yield pa.RecordBatch.from_arrays([part.column(1), pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), N_FEATURES).cast(pa.list_(pa.float32()))], names=["doc_id", "x"])


def described(docs: DataFrame) -> DataFrame:
    """(doc_id, x): descriptions of all texts, written to the shared folder."""
    return cut(docs.select("text", F.col("doc_id").cast("long").alias("doc_id")).mapInArrow(tw.lean(_described), "doc_id long, x array<float>"), "descriptions")


def _bins(batches):
    """Counts of the bins that a task sees; values are never negative, so their bits sort as they do."""
    seen: list[dict[int, int]] = [{} for _ in range(N_FEATURES)]
    for b in batches:
        bits = _matrix(b.column(0)).view(np.int32) >> _LOW_BITS
        for j, had in enumerate(seen):
            for v, n in zip(*map(np.ndarray.tolist, np.unique(bits[:, j], return_counts=True)), strict=True):
                had[v] = had.get(v, 0) + n
    for j, had in enumerate(seen):
        yield pa.RecordBatch.from_arrays([pa.array([j] * len(had), pa.int32()), pa.array(list(had), pa.int32()), pa.array(list(had.values()), pa.int64())], names=["j", "bin", "n"])


def quantiles(seen: DataFrame) -> list[np.ndarray]:
    """Of each description, the upper ends of the bins in which the ``SHARES`` of all rows lie.

    The counts of bins, the same in any order of tasks, come to the driver: a
    thousand for each power of two that a description takes, however many rows.
    """
    got = seen.select("x").mapInArrow(_bins, "j int, bin int, n long").groupBy("j", "bin").agg(F.sum("n").alias("n")).orderBy("j", "bin").toArrow()
    j, low, n = (np.asarray(got.column(c)) for c in ("j", "bin", "n"))
    top = (((low.astype(np.int64) + 1) << _LOW_BITS) - 1).astype(np.int32).view(np.float32)
    out = []
    for k in range(N_FEATURES):
        upto = np.cumsum(n[j == k])
        out.append(np.unique(top[j == k][np.searchsorted(upto, np.array(SHARES) * upto[-1], side="left")]))
    return out


def shares_reaching(seen: DataFrame, steps: Steps, models: list[tuple[np.ndarray, float]], cuts: np.ndarray) -> np.ndarray:
    """The share of all rows of (x, half) whose score by the other half's model is at least each cut."""
    shared = seen.sparkSession.sparkContext.broadcast((steps, models, cuts))

    def run(batches):
        steps, models, cuts = shared.value
        total = np.zeros(len(cuts) + 1, np.int64)
        for b in batches:
            for at in range(0, b.num_rows, 4096):
                part = b.slice(at, 4096)
                z = np.sort(other_half(models, steps(_matrix(part.column(0))), np.asarray(part.column(1))))
                total += np.append(len(z) - np.searchsorted(z, cuts, side="left"), len(z))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(total)), pa.int32()), pa.array(total)], names=["at", "n"])

    got = seen.select("x", "half").mapInArrow(run, "at int, n long").groupBy("at").agg(F.sum("n").alias("n")).orderBy("at").toArrow()
    n = np.asarray(got.column("n"))
    return n[:-1] / n[-1]


def train(docs: DataFrame, labels: DataFrame, most_positive: int = MOST_POSITIVE, most_unlabelled: int = MOST_UNLABELLED, seed: int = 11, seen: DataFrame | None = None) -> Model:
    """The model learnt from the documents and labels outside the held-out fold; ``seen`` are their descriptions, if already made."""
    mine = described(docs.filter(F.col("doc_id").isNotNull() & ~labelled.held_out(F.col("doc_id")))) if seen is None else None
    rows = (mine if seen is None else seen).filter(F.col("doc_id").isNotNull() & ~labelled.held_out(F.col("doc_id")))
    good = labelled.training(labels.select(F.col("doc_id").cast("long").alias("doc_id"), "quality"), "quality").filter("quality = 1").select("doc_id")
    rest = rows.join(good, "doc_id", "left_anti")
    pool = rest.groupBy("doc_id").agg(F.lit(0).alias("role"))
    ids = labelled.sample(good, most_positive, seed).select("doc_id", F.lit(1).alias("role")).unionByName(labelled.sample(pool, most_unlabelled, seed + 1))
    # At most most_positive + most_unlabelled ids; a repeated id gives one row.
    chosen = rows.join(F.broadcast(ids), "doc_id").groupBy("doc_id").agg(F.min("role").alias("role"), F.min("x").alias("x"))
    got = chosen.orderBy("doc_id").toArrow().combine_chunks()
    role = np.asarray(got.column("role"))
    if (role == 1).any() and (role == 0).any():
        steps = Steps(quantiles(rows))
        x = steps(_matrix(got.column("x").combine_chunks()))
        pos, unl = x[role == 1], x[role == 0]
        halves = np.arange(len(pos)) % 2, np.arange(len(unl)) % 2
        models = tell_apart(steps, pos, unl, halves)
        # Fitted rows are scored by the model that has not seen them, others by either.
        sides = docs.sparkSession.createDataFrame(pa.table({"doc_id": got.column("doc_id").filter(pa.array(role == 0)), "side": pa.array(halves[1], pa.int32())}), "doc_id long, side int")
        either = F.xxhash64(F.lit(seed + 2), "doc_id").bitwiseAND(F.lit(1)).cast("int")
        rest = rest.join(F.broadcast(sides), "doc_id", "left").withColumn("half", F.coalesce("side", either))
        prior = class_prior(other_half(models, pos, halves[0]), lambda cuts: shares_reaching(rest, steps, models, cuts))
        model = least_risk(steps, pos, unl, prior)
    else:
        model = Model(None, np.zeros(0), 0.0, 0.5)
    if mine is not None:
        drop(mine)
    return model


def scored(docs: DataFrame, model: Model, name: str = "score") -> DataFrame:
    """docs and the chance that a text is good."""
    inner = [f"c{i}" for i in range(len(docs.columns))]
    at = docs.columns.index("text")
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 512):
                part = b.slice(lo, 512)
                s = shared.value.score(describe(part.column(at)))
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(s, pa.float64())], names=[*inner, "made"])

    schema = T.StructType([*[T.StructField(n, f.dataType) for n, f in zip(inner, docs.schema.fields, strict=True)], T.StructField("made", T.DoubleType())])
    return docs.toDF(*inner).mapInArrow(tw.lean(run), schema).toDF(*docs.columns, name)


def scores_of(seen: DataFrame, model: Model) -> DataFrame:
    """(doc_id, score) of described texts."""
    shared = seen.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 4096):
                part = b.slice(at, 4096)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(shared.value.score(_matrix(part.column(1))), pa.float64())], names=["doc_id", "score"])

    return seen.select("doc_id", "x").mapInArrow(run, "doc_id long, score double")


def op8_quality(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    seen = described(docs)  # each text is described once
    out = scores_of(seen, train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), seen=seen))
    return out.select("doc_id", labelled.held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
