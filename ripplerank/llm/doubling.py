"""Removal of repeated passages by level-wise doubling.

A passage is a window of ``length`` consecutive words; its repeats lose their
words, its first start in order of (document, place) keeps them. Windows are
found level by level: at the first level a window is stood for by the least
hash among its grams of ``first`` words, and only windows whose
representative occurs again are looked at with grams of twice as many words,
and so on until the gram is the window itself, or no window is left. Equal
windows have equal representatives at every level, so no repeat is lost. As
neighbouring windows share their representative, a level sends one gram for
about six windows.

Each level is one exchange of packed hashes. Grams that repeat within a slice
of documents are settled there; the slice sends them on once, for the sake of
other slices, so a passage in a third of all documents makes no hot group.
Survivors meet the documents again by a broadcast while they are few (checked
bytes), else by a shuffle join.

Hashes: 64 bits for representatives, 96 for whole windows.
Nulls: a null text has no words; null ids come first in order. Rows of the
same id count as the same document. Extra columns pass through ``removed``.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import exchange as ex
from . import words as tw
from .scratch import cut

LENGTH = 20
FIRST = 10
_NULL_ID = -(2**63)


def representatives(w: tw.Words, n: int, length: int, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For windows of ``length`` words at ``starts``: where their least n-gram is (leftmost of equals), and all n-gram hashes."""
    grams = tw.grams(w.hash, n)
    span = length - n + 1
    if span == 1 or not len(starts):
        return starts, grams
    # Least value over spans of a power of two, then of two overlapping ones.
    low, at, width = grams.copy(), np.arange(len(grams)), 1
    while width * 2 <= span:
        m = len(low) - width
        left = low[:m] <= low[width:]
        low, at = np.where(left, low[:m], low[width:]), np.where(left, at[:m], at[width:])
        width *= 2
    a, b = starts, starts + span - width
    return np.where(low[a] <= low[b], at[a], at[b]), grams


def second(h: np.ndarray, at: np.ndarray, n: int) -> np.ndarray:
    """32 further bits of the n-grams at the given places."""
    out = np.zeros(len(at), dtype=np.uint64)
    for j in range(n):
        out = out * np.uint64(0x9E3779B97F4A7C15) + (h[at + j] ^ (h[at + j] >> np.uint64(29)))
    return (tw.mix(out) >> np.uint64(32)).astype(np.uint32)


_SENT = T.StructType([T.StructField("part", T.IntegerType()), T.StructField("slice", T.LongType()), T.StructField("kind", T.IntegerType()), T.StructField("blob", T.BinaryType())])
_ARROW = pa.schema([("part", pa.int32()), ("slice", pa.int64()), ("kind", pa.int32()), ("blob", pa.binary())])
_PLACES = T.StructType([T.StructField("p_id", T.LongType()), T.StructField("p_key", T.LongType()), T.StructField("places", T.BinaryType())])
#: What a row holds: facts for a shard, settled places of a slice, or the documents of a slice.
FACTS, PLACES, NAMES = 0, 1, 2


def runs(places: np.ndarray) -> bytes:
    """Sorted distinct places as starts and lengths of their runs."""
    if not len(places):
        return b""
    edge = np.flatnonzero(np.append(True, np.diff(places) != 1))
    return np.concatenate([places[edge], np.diff(np.append(edge, len(places)))]).astype(np.uint32).tobytes()


def from_runs(blob: bytes) -> np.ndarray:
    x = np.frombuffer(blob, np.uint32).astype(np.int64)
    start, size = x[: len(x) // 2], x[len(x) // 2 :]
    return np.repeat(start - np.concatenate([[0], np.cumsum(size)[:-1]]).astype(np.int64), size) + np.arange(size.sum()) if len(x) else x


def _table(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), _ARROW, strict=True)], schema=_ARROW)


def _send(n: int, length: int, final: bool, shards: int, with_places: bool):
    """Columns in: text, id, key and, after the first level, the places that survived."""

    def run(batches):
        for b in ex.slices(batches, 0):
            w = tw.split(b.column(0), tw.SPACED, lower=False)
            ids, keys = np.asarray(b.column(1)), np.asarray(b.column(2))
            starts = tw.whole(w, length)
            doc = w.doc[starts] if len(starts) else starts
            if with_places:  # windows whose representative at the level before survived
                rep, _ = representatives(w, n // 2, length, starts)
                alive = np.zeros(len(w.hash) + 1, bool)
                for d, blobs in enumerate(b.column(3).to_pylist()):
                    for x in blobs:
                        alive[w.first[d] + from_runs(x)] = True
                keep = alive[rep]
                starts, doc = starts[keep], doc[keep]
            if not len(starts):
                continue
            rep, grams = representatives(w, n, length, starts)
            at, pick = np.unique(rep, return_index=True)
            d = doc[pick]
            h = grams[at]
            more = second(w.hash, at, n) if final else np.zeros(len(at), np.uint32)
            place = at - w.first[d]
            # The first of equal grams in this slice stands for all.
            order = np.lexsort((place, keys[d], ids[d], more, h))
            fresh = ex.by_first(order, h, more)
            group = np.cumsum(fresh) - 1
            lead = order[fresh]
            again = np.bincount(group) > 1
            if final:
                head = lead[group]
                later = order[(~fresh) & ((ids[d][order] != ids[d][head]) | (place[order] != place[head]))]
            else:
                later = order[again[group]]
            name = ex.name_of(keys, ids)
            rows = [(name % shards, name, NAMES, ex.pack(ids, keys))]
            if len(later):
                rows.append((name % shards, name, PLACES, ex.pack(d[later].astype(np.uint16), place[later].astype(np.uint32))))
            shard = (h[lead] % np.uint64(shards)).astype(np.int64)
            o = np.argsort(shard, kind="stable")
            cuts = np.searchsorted(shard[o], np.arange(shards + 1))
            for s in np.flatnonzero(np.diff(cuts)):
                x = lead[o[cuts[s] : cuts[s + 1]]]
                g = again[o[cuts[s] : cuts[s + 1]]]
                # Only the last level needs to know which document is first.
                rows.append((int(s), name, FACTS, ex.pack(h[x], more[x] if final else more[:0], d[x].astype(np.uint16), place[x].astype(np.uint32), g, ids[d[x]] if final else ids[:0])))
            yield _table(rows)

    return run


def _settle(final: bool, shards: int):
    """In: all that was sent for some shards. Out, to each slice: places that occur again, or, at the last level, that are not the first."""

    def run(batches):
        held, names = [], []
        for b in batches:
            kind = np.asarray(b.column(2))
            pass_on = np.flatnonzero(kind != FACTS)
            if len(pass_on):
                yield b.take(pa.array(pass_on))
            for i in np.flatnonzero(kind == FACTS):
                held.append(ex.unpack(b.column(3)[int(i)].as_py(), "<u8", "<u4", "<u2", "<u4", "?", "<i8"))
                names.append(b.column(1)[int(i)].as_py())
        if not held:
            return
        sizes = np.array([len(x[0]) for x in held])
        h = np.concatenate([x[0] for x in held])
        doc, place, again = (np.concatenate([x[j] for x in held]) for j in (2, 3, 4))
        part = np.repeat(np.arange(len(held)), sizes)
        more = np.concatenate([x[1] for x in held]) if final else None
        ids = np.concatenate([x[5] for x in held]) if final else None
        held.clear()
        if final:
            order = np.lexsort((place, ids, more, h))
            fresh = ex.by_first(order, h, more)
            head = order[fresh][np.cumsum(fresh) - 1]
            later = order[(ids[order] != ids[head]) | (place[order] != place[head])]
        else:
            order = np.argsort(h, kind="stable")
            group = np.cumsum(ex.by_first(order, h)) - 1
            # Of what repeats within its own slice all places were settled there.
            repeated = (np.bincount(group) > 1) | (np.bincount(group, again[order]) > 0)
            later = order[repeated[group] & ~again[order]]
        later = later[np.argsort(part[later], kind="stable")]
        cuts = np.searchsorted(part[later], np.arange(len(names) + 1))
        rows = [(names[i] % shards, names[i], PLACES, ex.pack(doc[later[a:e]], place[later[a:e]])) for i, (a, e) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)) if e > a]
        for at in range(0, len(rows), 256):
            yield _table(rows[at : at + 256])

    return run


def _gather(batches):
    """In: all places of some slices. Out: a row for each document with places."""
    names: dict[int, tuple] = {}
    held: dict[int, list] = {}
    for b in batches:
        for name, kind, blob in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), b.column(3), strict=True):
            if kind == NAMES:
                names[name] = tuple(ex.unpack(blob.as_py(), "<i8", "<i8"))
            else:
                held.setdefault(name, []).append(ex.unpack(blob.as_py(), "<u2", "<u4"))
    for name in sorted(held):
        parts = held.pop(name)
        ids, keys = names[name]
        at = np.unique(np.concatenate([p[0].astype(np.uint64) << np.uint64(32) | p[1] for p in parts]))
        doc, place = (at >> np.uint64(32)).astype(np.int64), (at & np.uint64(0xFFFFFFFF)).astype(np.int64)
        edge = np.flatnonzero(np.append(True, doc[1:] != doc[:-1]))
        of = doc[edge]
        yield pa.RecordBatch.from_arrays([pa.array(ids[of]), pa.array(keys[of]), pa.array([runs(place[a:e]) for a, e in zip(edge, np.append(edge, len(doc))[1:], strict=True)], pa.binary())], names=_PLACES.names)


def _keyed(docs: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select(text.alias("text"), F.coalesce(F.col("doc_id").cast("long"), F.lit(_NULL_ID)).alias("id"), F.xxhash64(text).alias("key"))


def _level(rows: DataFrame, n: int, length: int, shards: int, with_places: bool, final: bool | None = None) -> DataFrame:
    """(p_id, p_key, places) of the documents with places that survive the level; at a final one, that are not the first."""
    final = n == length if final is None else final
    sent = rows.mapInArrow(_send(n, length, final, shards, with_places), _SENT).repartitionById(shards, "part")
    back = sent.mapInArrow(_settle(final, shards), _SENT).repartition(shards, "slice")
    # Rows alike in id and text share what any of them has.
    return cut(back.mapInArrow(_gather, _PLACES).groupBy("p_id", "p_key").agg(F.collect_set("places").alias("places")), f"doubling-{n}")


def repeats(docs: DataFrame, length: int = LENGTH, first: int = FIRST, shards: int | None = None) -> DataFrame:
    """(p_id, p_key, places): starts of windows that also start earlier, by document."""
    shards = shards or ex.shards_for(docs)
    rows, n = _keyed(docs), first
    if length % first or (length // first) & (length // first - 1):
        raise ValueError("length must be first times a power of two")
    alive = _level(rows, n, length, shards, False)
    while n < length:
        ex.collect_garbage(docs)
        n *= 2
        alive = _level(ex.meet(rows, alive, [("id", "p_id"), ("key", "p_key")], "inner").select("text", "id", "key", "places"), n, length, shards, True)
    ex.collect_garbage(docs)
    return alive


def levels(docs: DataFrame, first: int = FIRST, most: int | None = None, shards: int | None = None) -> list[tuple[int, DataFrame]]:
    """(n, (p_id, p_key, places)) for n = first, twice that and so on: starts of all windows of n words that occur again.

    Only what repeats at one length is looked at at twice that length; it ends
    with the first length at which nothing repeats, which is not listed, or
    above ``most``.
    """
    shards = shards or ex.shards_for(docs)
    rows, n, out = _keyed(docs), first, []
    alive = _level(rows, n, n, shards, False, False)
    while not alive.isEmpty():
        out.append((n, alive))
        n *= 2
        if most and n > most:
            break
        ex.collect_garbage(docs)
        alive = _level(ex.meet(rows, alive, [("id", "p_id"), ("key", "p_key")], "inner").select("text", "id", "key", "places"), n, n, shards, True, False)
    return out


def _strip(length: int):
    def run(batches):
        for b in ex.slices(batches, 0):
            texts, places = b.column(0), b.column(2)
            total, gone, sha = [], [], []
            for text, at in zip(texts, places, strict=True):
                words = (text.as_py() or "").encode("utf-8", "replace").split()
                total.append(len(words))
                if at.is_valid:
                    step = np.zeros(len(words) + 1, np.int64)
                    for blob in at.as_py():
                        x = np.frombuffer(blob, np.uint32).astype(np.int64)
                        start, size = x[: len(x) // 2], x[len(x) // 2 :]
                        np.add.at(step, start, 1)
                        np.add.at(step, start + size - 1 + length, -1)
                    hit = np.cumsum(step[:-1]) > 0
                    gone.append(int(hit.sum()))
                    words = [words[i] for i in np.flatnonzero(~hit)]
                else:
                    gone.append(0)
                sha.append(b" ".join(words))
            yield pa.RecordBatch.from_arrays([b.column(1), pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array(sha, pa.binary())], names=["doc_id", "n_words", "n_removed", "kept"])

    return run


def removed(docs: DataFrame, length: int = LENGTH, first: int = FIRST, shards: int | None = None) -> DataFrame:
    """doc_id, n_words, n_removed and kept text (UTF-8, words joined by a space) of every document."""
    marks = repeats(docs, length, first, shards)
    rows = _keyed(docs).withColumn("doc_id", F.when(F.col("id") != _NULL_ID, F.col("id")))
    rows = ex.meet(rows, marks, [("id", "p_id"), ("key", "p_key")], "left").select("text", "doc_id", "places")
    return rows.mapInArrow(_strip(length), "doc_id long, n_words long, n_removed long, kept binary")


def op7_doubling(spark, sf_dir: str) -> DataFrame:
    out = removed(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


#: Every window of every document, ranked by its first start.
OP7_SQL = r"""
WITH d AS (SELECT doc_id, coalesce(regexp_extract_all(text, '[^\x20\x09-\x0D]+'), []) AS w FROM documents),
win AS (
  SELECT doc_id, i, md5(array_to_string(list_slice(w, i, i + 19), ' ')) AS h
  FROM (SELECT doc_id, w, unnest(range(1, len(w) - 18)) AS i FROM d WHERE len(w) >= 20)),
dup AS (SELECT doc_id, i FROM (SELECT *, row_number() OVER (PARTITION BY h ORDER BY doc_id, i) AS r FROM win) WHERE r > 1),
gone AS (SELECT doc_id, list(DISTINCT p) AS ps FROM (SELECT doc_id, unnest(range(i, i + 20)) AS p FROM dup) GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(len(ps), 0)::BIGINT AS n_removed,
       sha256(array_to_string(CASE WHEN ps IS NULL THEN w ELSE [w[j] FOR j IN range(1, len(w) + 1) IF NOT list_contains(ps, j)] END, ' ')) AS kept_sha256
FROM d LEFT JOIN gone USING (doc_id)
"""
