"""Benchmark decontamination by winnowing.

Of each run of ``W`` consecutive K-grams of words the one with the smallest
hash is a fingerprint. Two texts that share W + K - 1 words share such a run,
hence its fingerprint: no shared window of that length is missed. Test
fingerprints are matched with those of the documents, each match is extended
to the windows that hold it, and a window counts only if its words are equal
byte for byte.

Fingerprints of documents meet those of the items in a semi join by hash; only
documents with a common one are read again, their windows around the matches
meet the items' windows in a join on hash and words, and what is found meets
the documents. Many rows of one fingerprint are split by adaptive skew joins,
as the items' side has one row a fingerprint. If all items together have at
most ``BLOCK_WORDS`` words, checked first, their fingerprints and windows are
one block that is broadcast, and documents pass through one map without a
shuffle. Both ways give the same rows. Items shorter than a window are windows
of their own length, looked up at every place of a document.

Nulls: a null text has no words; a null item id is a hit but is not listed.
Equal items and repeated rows each count as they stand; texts without words
give empty lists; an empty table of items gives no hits. Extra columns of
``docs`` pass through, but for one named as the result, which it replaces.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import exchange as ex
from . import words as tw
from .scratch import cut

WINDOW, K = 10, 5
W = WINDOW - K + 1
#: Most words of test items in a block; a block takes about 200 bytes a word on each worker.
BLOCK_WORDS = 1_000_000

HIT = T.StructType([T.StructField("n_words", T.LongType()), T.StructField("spans", T.ArrayType(T.ArrayType(T.LongType()))), T.StructField("items", T.ArrayType(T.LongType()))])


def fingerprints(grams: np.ndarray, at: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Which of the K-grams at ``at`` are the smallest of some run of W within their text's K-grams [lo, hi)."""
    low = np.full(len(at), False)
    mine = grams[at]
    window = np.stack([np.where((at + j >= lo) & (at + j < hi), grams[np.clip(at + j, 0, len(grams) - 1)], np.uint64(0)) for j in range(-W + 1, W)])
    within = np.stack([(at + j >= lo) & (at + j < hi) for j in range(-W + 1, W)])
    for s in range(W):  # the run starts W-1-s before the gram
        run, whole = window[s : s + W], within[s : s + W].all(axis=0)
        low |= whole & (run.min(axis=0) == mine)
    return low


class Block:
    """Fingerprints and windows of some test items, as sorted arrays."""

    def __init__(self, items: list[tuple[int | None, str]]):
        ids = np.array([-1 if i is None else i for i, _ in items], dtype=np.int64)
        known = np.array([i is not None for i, _ in items], dtype=bool)
        w = tw.split(pa.array([t for _, t in items], pa.string()), tw.ALNUM, lower=True)
        counts = w.counts
        text = w.data.tobytes().lower()
        words = [text[a:b] for a, b in zip(w.start, w.end, strict=True)]
        self.windows: dict[int, tuple[np.ndarray, list[bytes], list[list[int]]]] = {}
        for n in sorted({int(c) for c in np.minimum(counts, WINDOW)} - {0}):
            of: dict[bytes, set[int]] = {}
            hashes: dict[bytes, int] = {}
            docs = np.flatnonzero(counts >= WINDOW) if n == WINDOW else np.flatnonzero(counts == n)
            for d in docs:
                first, last = int(w.first[d]), int(w.first[d + 1])
                at = np.arange(first, last - n + 1)
                for i, h in zip(at, tw.grams_at(w.hash, at, n), strict=True):
                    said = b" ".join(words[i : i + n])
                    hashes[said] = int(h)
                    of.setdefault(said, set()).update([int(ids[d])] if known[d] else [])
            keys = sorted(of, key=hashes.__getitem__)
            self.windows[n] = (np.array([hashes[k] for k in keys], dtype=np.uint64), keys, [sorted(of[k]) for k in keys])
        grams = tw.grams(w.hash, K)
        at = tw.whole(w, K)
        doc = w.doc[at]
        marks = at[fingerprints(grams, at, w.first[doc], w.first[doc + 1] - K + 1)] if len(at) else at
        self.marks = np.unique(grams[marks]) if len(marks) else np.zeros(0, np.uint64)
        self.sieve = np.zeros(1 << 22, dtype=bool)
        self.sieve[(self.marks & np.uint64((1 << 22) - 1)).astype(np.int64)] = True

    def places(self, w: tw.Words) -> Iterator[tuple[int, np.ndarray]]:
        """Window length and candidate starts of windows in the documents."""
        for n in self.windows:
            if n < WINDOW:
                yield n, tw.whole(w, n)
        if WINDOW in self.windows:
            grams = tw.grams(w.hash, K)
            at = np.flatnonzero(self.sieve[(grams & np.uint64((1 << 22) - 1)).astype(np.int64)])
            at = at[np.isin(grams[at], self.marks)]
            doc = np.searchsorted(w.first, at, side="right") - 1
            lo, hi = w.first[doc], w.first[doc + 1]
            fits = at + K <= hi
            at, lo, hi = at[fits], lo[fits], hi[fits]
            marked = fingerprints(grams, at, lo, hi - K + 1) if len(at) else np.zeros(0, bool)
            at, lo, hi = at[marked], lo[marked], hi[marked]
            starts = [(at - j)[(at - j >= lo) & (at - j + WINDOW <= hi)] for j in range(W)]
            yield WINDOW, np.unique(np.concatenate(starts))

    def hits(self, w: tw.Words) -> tuple[np.ndarray, np.ndarray, list[list[int]]]:
        """Start, end and items of the windows found."""
        starts, ends, items = [], [], []
        for n, at in self.places(w):
            table, said, of = self.windows[n]
            h = tw.grams_at(w.hash, at, n)
            where = np.minimum(np.searchsorted(table, h), max(0, len(table) - 1))
            found = np.flatnonzero(table[where] == h) if len(table) else np.zeros(0, np.int64)
            for i in found:
                a, k = int(at[i]), int(where[i])
                while k < len(table) and table[k] == h[i]:
                    if b" ".join(w.text(j).lower() for j in range(a, a + n)) == said[k]:
                        starts.append(a)
                        ends.append(a + n)
                        items.append(of[k])
                        break
                    k += 1
        return np.array(starts, np.int64), np.array(ends, np.int64), items


def merged(w: tw.Words, starts: np.ndarray, ends: np.ndarray) -> list[list[list[int]]]:
    """The hit words of each text as spans, from windows given by places among all words."""
    total = len(w.hash)
    step = np.bincount(starts, minlength=total + 1) - np.bincount(ends, minlength=total + 1)
    hit = np.cumsum(step[:total]) > 0
    spans: list[list[list[int]]] = [[] for _ in range(len(w.first) - 1)]
    if hit.any():
        edge, stop = hit.copy(), hit.copy()
        edge[1:] &= ~hit[:-1]
        heads = w.first[:-1][w.first[:-1] < total]
        edge[heads] = hit[heads]
        stop[:-1] &= ~hit[1:]
        tails = w.first[1:] - 1
        tails = tails[tails >= 0]
        stop[tails] = hit[tails]
        a, e = np.flatnonzero(edge), np.flatnonzero(stop) + 1
        for d, x, y in zip(np.searchsorted(w.first, a, side="right") - 1, a, e, strict=True):
            spans[int(d)].append([int(x - w.first[d]), int(y - w.first[d])])
    return spans


def _hits(batch: pa.RecordBatch, w: tw.Words, starts: np.ndarray, ends: np.ndarray, named: dict[int, set[int]], drop: int = 0) -> pa.RecordBatch:
    spans = merged(w, starts, ends)
    out = pa.array([{"n_words": int(n), "spans": spans[d], "items": sorted(named.get(d, ()))} for d, n in enumerate(w.counts)], _ARROW)
    return pa.RecordBatch.from_arrays([*batch.columns[: batch.num_columns - drop], out], names=[*batch.schema.names[: batch.num_columns - drop], "hit"])


def _pass(block, text_at: int):
    def run(batches):
        b = block.value
        for batch in ex.slices(batches, text_at):
            w = tw.split(batch.column(text_at), tw.ALNUM, lower=True)
            starts, ends, items = b.hits(w)
            named: dict[int, set[int]] = {}
            for d, x in zip(np.searchsorted(w.first, starts, side="right") - 1, items, strict=True):
                named.setdefault(int(d), set()).update(x)
            yield _hits(batch, w, starts, ends, named)

    return run


_ARROW = pa.struct([("n_words", pa.int64()), ("spans", pa.list_(pa.list_(pa.int64()))), ("items", pa.list_(pa.int64()))])


# --- by joins, for items of any number ----------------------------------------
#: A hash of a fingerprint, or of a window of fewer than WINDOW words, tells which it is.
_KIND = np.uint64(0x9E3779B97F4A7C15)


def _tagged(h: np.ndarray, n: int) -> np.ndarray:
    return tw.mix(h ^ (_KIND * np.uint64(n)))


def _said(w: tw.Words, at: np.ndarray, n: int) -> list[bytes]:
    lower = tw._LOWER[w.data]
    return [b" ".join(lower[w.start[j] : w.end[j]].tobytes() for j in range(a, a + n)) for a in at.tolist()]


def _windows(batches):
    """(n, hash, said, item_id) of each window of items in columns text and item_id."""
    for b in batches:
        for lo in range(0, b.num_rows, 256):
            part = b.slice(lo, 256)
            w = tw.split(part.column(0), tw.ALNUM, lower=True)
            counts = w.counts
            for n in range(1, WINDOW + 1):
                at = tw.whole(w, n)
                doc = w.doc[at]
                at = at[counts[doc] >= WINDOW] if n == WINDOW else at[counts[doc] == n]
                if len(at):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), n, np.int32)), pa.array(tw.grams_at(w.hash, at, n).view(np.int64)), pa.array(_said(w, at, n), pa.binary()), part.column(1).take(pa.array(w.doc[at]))], names=["n", "hash", "said", "item_id"])


def _marks(w: tw.Words) -> tuple[np.ndarray, np.ndarray]:
    """Places and hashes of the fingerprints of texts of WINDOW words or more."""
    grams, at = tw.grams(w.hash, K), tw.whole(w, K)
    if not len(at):
        return at, grams[:0]
    doc = w.doc[at]
    at = at[fingerprints(grams, at, w.first[doc], w.first[doc + 1] - K + 1)]
    return at, grams[at]


def _item_marks(batches):
    for b in batches:
        for lo in range(0, b.num_rows, 256):
            w = tw.split(b.slice(lo, 256).column(0), tw.ALNUM, lower=True)
            yield pa.RecordBatch.from_arrays([pa.array(np.unique(_tagged(_marks(w)[1], WINDOW)).view(np.int64))], names=["mark"])


def _doc_marks(lengths: list[int]):
    """(id, key, mark) of the distinct fingerprints, and grams of the items' short lengths, of each text."""

    def run(batches):
        for b in ex.slices(batches, 0):
            w = tw.split(b.column(0), tw.ALNUM, lower=True)
            at, h = _marks(w)
            doc, mark = [w.doc[at]], [_tagged(h, WINDOW)]
            for n in lengths:
                at = tw.whole(w, n)
                doc.append(w.doc[at])
                mark.append(_tagged(tw.grams_at(w.hash, at, n), n))
            doc, mark = np.concatenate(doc), np.concatenate(mark)
            order = np.lexsort((mark, doc))
            pick = order[ex.by_first(order, doc, mark)] if len(order) else order
            of = pa.array(doc[pick])
            yield pa.RecordBatch.from_arrays([b.column(1).take(of), b.column(2).take(of), pa.array(mark[pick].view(np.int64))], names=["id", "key", "mark"])

    return run


def _extended(lengths: list[int]):
    """(id, key, place, n, hash, said) of the windows around matched fingerprints; columns in: text, id, key, marks."""

    def run(batches):
        for b in ex.slices(batches, 0):
            w = tw.split(b.column(0), tw.ALNUM, lower=True)
            known = np.asarray(b.column(3).values).view(np.uint64) if b.num_rows else np.zeros(0, np.uint64)
            at, h = _marks(w)
            at = at[np.isin(_tagged(h, WINDOW), known)]
            doc = w.doc[at]
            lo, hi = w.first[doc], w.first[doc + 1]
            places = [(WINDOW, np.unique(np.concatenate([(at - j)[(at - j >= lo) & (at - j + WINDOW <= hi)] for j in range(W)])))]
            for n in lengths:
                at = tw.whole(w, n)
                places.append((n, at[np.isin(_tagged(tw.grams_at(w.hash, at, n), n), known)]))
            for n, at in places:
                if len(at):
                    of = pa.array(w.doc[at])
                    yield pa.RecordBatch.from_arrays([b.column(1).take(of), b.column(2).take(of), pa.array((at - w.first[w.doc[at]]).astype(np.int64)), pa.array(np.full(len(at), n, np.int32)), pa.array(tw.grams_at(w.hash, at, n).view(np.int64)), pa.array(_said(w, at, n), pa.binary())], names=["id", "key", "place", "n", "hash", "said"])

    return run


def _found(text_at: int):
    """The last columns in are windows, as places and lengths, and items."""

    def run(batches):
        for b in ex.slices(batches, text_at):
            w = tw.split(b.column(text_at), tw.ALNUM, lower=True)
            starts, ends, named = [], [], {}
            for d, (wins, items) in enumerate(zip(b.column(b.num_columns - 2).to_pylist(), b.column(b.num_columns - 1).to_pylist(), strict=True)):
                for x in wins or ():
                    starts.append(int(w.first[d]) + x["place"])
                    ends.append(int(w.first[d]) + x["place"] + x["n"])
                named[d] = set(items or ())
            yield _hits(b, w, np.array(starts, np.int64), np.array(ends, np.int64), named, drop=2)

    return run


def found(rows: DataFrame, bench: DataFrame) -> DataFrame:
    """(f_id, f_key, wins, items) of the rows (text, id, key) with windows of the items."""
    items = bench.select(F.coalesce(F.col("text"), F.lit("")).alias("text"), F.col("item_id").cast("long").alias("item_id"))
    wins = cut(items.mapInArrow(_windows, "n int, hash long, said binary, item_id long").distinct(), "winnow-windows")
    lengths = sorted(r[0] for r in wins.filter(f"n < {WINDOW}").select("n").distinct().collect())
    tags = wins.filter(f"n < {WINDOW}").select("n", "hash").distinct().mapInArrow(_short_marks, "mark long")
    marks = cut(items.mapInArrow(_item_marks, "mark long").unionByName(tags).distinct(), "winnow-marks")
    met = rows.mapInArrow(tw.lean(_doc_marks(lengths)), "id long, key long, mark long").join(marks, "mark", "left_semi")
    met = cut(met.groupBy(F.col("id").alias("f_id"), F.col("key").alias("f_key")).agg(F.collect_set("mark").alias("marks")), "winnow-met")
    again = ex.meet(rows, met, [("id", "f_id"), ("key", "f_key")], "inner").select("text", "id", "key", "marks")
    tried = again.mapInArrow(tw.lean(_extended(lengths)), "id long, key long, place long, n int, hash long, said binary").dropDuplicates(["id", "key", "place", "n"])
    hit = tried.join(wins, ["n", "hash", "said"]).groupBy(F.col("id").alias("f_id"), F.col("key").alias("f_key"))
    return cut(hit.agg(F.collect_set(F.struct("place", "n")).alias("wins"), F.collect_set("item_id").alias("items")), "winnow-found")


def _short_marks(batches):
    for b in batches:
        n, h = np.asarray(b.column(0)), np.asarray(b.column(1)).view(np.uint64)
        mark = tw.mix(h ^ (_KIND * n.astype(np.uint64)))
        yield pa.RecordBatch.from_arrays([pa.array(mark.view(np.int64))], names=["mark"])


def words_of(bench: DataFrame) -> int:
    """An upper bound of the words of all items."""
    return bench.agg(F.coalesce(F.sum(F.octet_length("text") / 2 + 1), F.lit(0)).cast("long")).first()[0]


def decontaminate(docs: DataFrame, bench: DataFrame, block_words: int = BLOCK_WORDS, name: str = "hit") -> DataFrame:
    """docs with a struct ``name``: n_words, spans of hit words, ids of items with occurring windows."""
    spark, keep = docs.sparkSession, [c for c in docs.columns if c != name]
    inner = [f"c{i}" for i in range(len(keep))]  # no clash with names of the input
    picked = docs.select(*ex.columns(keep))
    out, text_at = picked.toDF(*inner), keep.index("text")
    fields = [T.StructField(n, f.dataType) for n, f in zip(inner, picked.schema.fields, strict=True)]
    schema = T.StructType([*fields, T.StructField("hit", HIT)])
    if words_of(bench) <= block_words:
        items = [(r[0], r[1] or "") for r in bench.select(F.col("item_id").cast("long"), "text").collect()]
        out = out.mapInArrow(tw.lean(_pass(spark.sparkContext.broadcast(Block(items)), text_at)), schema)
    else:
        text = F.coalesce(F.col(f"c{text_at}"), F.lit(""))
        ident = F.coalesce(F.col(f"c{keep.index('doc_id')}").cast("long"), F.lit(-(2**63))) if "doc_id" in keep else F.lit(0).cast("long")
        rows = out.select(text.alias("text"), ident.alias("id"), F.xxhash64(text).alias("key")).dropDuplicates(["id", "key"])
        hits = found(rows, bench)
        out = ex.meet(out.withColumns({"r_id": ident, "r_key": F.xxhash64(text)}), hits, [("r_id", "f_id"), ("r_key", "f_key")], "left").select(*inner, "wins", "items")
        out = out.mapInArrow(tw.lean(_found(text_at)), schema)
    return out.toDF(*keep, name)


def op2_winnowing(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    ids = F.array_join(F.array_sort(F.transform("hit.items", lambda x: x.cast("string"))), ",")
    hit = F.aggregate("hit.spans", F.lit(0).cast("long"), lambda a, s: a + s[1] - s[0])
    return out.select("doc_id", "hit.n_words", hit.alias("n_hit"), F.size("hit.items").cast("long").alias("n_items"), F.sha2(ids.cast("binary"), 256).alias("items_sha256"), (hit > 0).alias("contaminated"))


#: Every window of every document against every window of the items.
OP2_SQL = r"""
WITH b AS (
  SELECT item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM benchmark WHERE text IS NOT NULL),
bw AS (
  SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(list_slice(w, i, i + least(len(w), 10) - 1), ' ') AS said
  FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS i FROM b WHERE len(w) > 0)),
lens AS (SELECT DISTINCT n FROM bw),
d AS (
  SELECT row_number() OVER () AS r, doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), []) AS w
  FROM documents),
dw AS (
  SELECT r, n, i, array_to_string(list_slice(w, i, i + n - 1), ' ') AS said
  FROM (SELECT r, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d JOIN lens ON len(w) >= n)),
hits AS (SELECT r, i, dw.n, item_id FROM dw JOIN bw ON dw.n = bw.n AND dw.said = bw.said),
words AS (SELECT r, count(DISTINCT p)::BIGINT AS n_hit FROM (SELECT r, unnest(range(i, i + n)) AS p FROM hits) GROUP BY r),
items AS (SELECT r, count(*)::BIGINT AS n_items, string_agg(id, ',' ORDER BY encode(id)) AS ids FROM (SELECT DISTINCT r, item_id::VARCHAR AS id FROM hits WHERE item_id IS NOT NULL) GROUP BY r)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN words USING (r) LEFT JOIN items USING (r)
"""
