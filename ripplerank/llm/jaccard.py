"""N-gram Jaccard join by rare-first prefix filtering.

A document is the set of its distinct word n-grams. All sets are put in one
order of tokens, rare first. If two sets are similar enough, the least rare
token that both prefixes could share is found in short prefixes: of a set of
n tokens, n - ceil(t n) + 1. Tokens that only one document has come first in
the order and can match nothing, so a set whose prefix they fill is done;
of the others the rest of the prefix is joined.

1. Document counts: packed hashes of all n-grams are exchanged once. A token
   with count one is dropped there; the others come back to their documents
   with a class of their count. A token in many documents of one slice is
   hot: it is sent as a count, and its class is the last.
2. Copies, documents of equal sets, become one set.
3. Candidates share a prefix token and pass the length and positional
   filters. First only neighbours in each token's list (by length) are taken;
   then every set with the few of its list that have fewest rarer tokens, if
   no link has joined them yet; last, all pairs of what is still apart.
   Groups of near copies thus cost links in proportion to their size, and no
   link between components is lost.
4. A suffix filter bounds the overlap by counts of tokens in parts of the
   hash space; what is left is verified once per pair on the whole sets.

Nulls: a null or wordless text has no tokens and no links. Rows of one id are
one document; rows without an id are documents by their text. Fewer words
than n are one token. Extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import exchange as ex
from . import words as tw
from .components import components
from .scratch import cut, drop

NGRAM = 5
#: Similarity of 80 to 100.
PERCENT = 80
#: Documents of one slice that make a token hot.
HOT = 64
PARTS = 64
#: Ids from here on stand for rows without one.
NO_ID = 1 << 62


def prefix(n, percent: int = PERCENT):
    """Tokens of a set of n that must meet a prefix of any similar set."""
    return n - (n * percent + 99) // 100 + 1


def least_overlap(n, m, percent: int = PERCENT):
    return -(-percent * (n + m) // (100 + percent))


def keyed(docs: DataFrame) -> DataFrame:
    """text, id and a hash of the text; ids of rows without one lie above all others."""
    text = F.coalesce(F.col("text"), F.lit(""))
    key = F.xxhash64(text)
    return docs.select(text.alias("text"), F.coalesce(F.col("doc_id").cast("long"), key.bitwiseAND(F.lit(NO_ID // 2 - 1)) + F.lit(NO_ID)).alias("id"), key.alias("key"))


_SENT = T.StructType([T.StructField("part", T.IntegerType()), T.StructField("slice", T.LongType()), T.StructField("kind", T.IntegerType()), T.StructField("blob", T.BinaryType())])
_ARROW = pa.schema([("part", pa.int32()), ("slice", pa.int64()), ("kind", pa.int32()), ("blob", pa.binary())])
#: What a row holds: tokens for a shard, hot tokens of a slice, the documents of a slice, or counted tokens of a slice.
TOKENS, HOT_TOKENS, NAMES, COUNTED = 0, 1, 2, 3
_SHIFT = np.uint64(48)
_LOW = np.uint64((1 << 48) - 1)


def _token(shard: np.ndarray, low: np.ndarray) -> np.ndarray:
    return ((shard.astype(np.uint64) & np.uint64(0x7FFF)) << _SHIFT | low).astype(np.int64)


def _six(low: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return (low & np.uint64(0xFFFFFFFF)).astype(np.uint32), (low >> np.uint64(32)).astype(np.uint16)


def _whole(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return a.astype(np.uint64) | b.astype(np.uint64) << np.uint64(32)


def _table(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), _ARROW, strict=True)], schema=_ARROW)


def _send(shards: int, ngram: int):
    def run(batches):
        for b in ex.slices(batches, 0):
            w = tw.split(b.column(0), tw.SPACED, lower=True)
            ids, keys = np.asarray(b.column(1)), np.asarray(b.column(2))
            doc, h = tw.shingles(w, ngram)
            if not len(h):
                continue
            sizes = np.bincount(doc, minlength=len(ids))
            order = np.argsort(h, kind="stable")
            h, doc = h[order], doc[order].astype(np.uint16)
            fresh = np.flatnonzero(np.append(True, h[1:] != h[:-1]))
            counts = np.diff(np.append(fresh, len(h)))
            # Hashes are in order, and shards are ranges of them.
            shard = ((h >> np.uint64(40)) * np.uint64(shards) >> np.uint64(24)).astype(np.int64)
            low, hot = h & _LOW, np.repeat(counts >= HOT, counts)
            name = ex.name_of(keys, ids)
            rows = [(name % shards, name, NAMES, ex.pack(ids, keys, sizes.astype(np.uint32)))]
            if hot.any():
                rows.append((name % shards, name, HOT_TOKENS, ex.pack(doc[hot], _token(shard[hot], low[hot]))))
            cuts = np.searchsorted(shard, np.arange(shards + 1))
            heads = np.searchsorted(fresh, cuts)
            for s in np.flatnonzero(np.diff(cuts)):
                at = slice(cuts[s], cuts[s + 1])
                cold = ~hot[at]
                lead = fresh[heads[s] : heads[s + 1]][counts[heads[s] : heads[s + 1]] >= HOT]
                rows.append((int(s), name, TOKENS, ex.pack(*_six(low[at][cold]), doc[at][cold], low[lead])))
            yield _table(rows)

    return run


def _count(shards: int):
    """In: all that was sent for some shards. Out, to each slice: tokens of two documents or more, with their documents and classes."""

    def run(batches):
        held: dict[int, list] = {}
        for b in batches:
            kind = np.asarray(b.column(2))
            pass_on = np.flatnonzero(kind != TOKENS)
            if len(pass_on):
                yield b.take(pa.array(pass_on))
            for i in np.flatnonzero(kind == TOKENS):
                held.setdefault(b.column(0)[int(i)].as_py(), []).append((b.column(1)[int(i)].as_py(), b.column(3)[int(i)].as_py()))
        for s in sorted(held):
            rows = held.pop(s)
            names = [n for n, _ in rows]
            parts = [ex.unpack(x, "<u4", "<u2", "<u2", "<u8") for _, x in rows]
            del rows
            low = np.concatenate([_whole(p[0], p[1]) for p in parts])
            doc = np.concatenate([p[2] for p in parts])
            of = np.repeat(np.arange(len(parts), dtype=np.int32), [len(p[2]) for p in parts])
            hot_low = np.unique(np.concatenate([p[3] for p in parts]))
            del parts
            order = np.argsort(low, kind="stable")
            low, doc, of = low[order], doc[order], of[order]
            del order
            fresh = np.flatnonzero(np.append(True, low[1:] != low[:-1])) if len(low) else np.zeros(0, np.int64)
            counts = np.diff(np.append(fresh, len(low)))
            hot = np.isin(low[fresh], hot_low)
            rank = np.minimum(254, np.floor(np.log2(np.maximum(counts, 1)) * 4)).astype(np.uint8)
            rank[hot] = 255
            keep = np.repeat((counts > 1) | hot, counts)
            low, doc, of, rank = low[keep], doc[keep], of[keep], np.repeat(rank, counts)[keep]
            order = np.argsort(of, kind="stable")
            low, doc, of, rank = low[order], doc[order], of[order], rank[order]
            cuts = np.searchsorted(of, np.arange(len(names) + 1))
            out = [(names[i] % shards, names[i], COUNTED, ex.pack(*_six(low[a:e]), doc[a:e], rank[a:e], np.array([s], np.int64))) for i, (a, e) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)) if e > a]
            for at in range(0, len(out), 256):
                yield _table(out[at : at + 256])

    return run


_SET = T.StructType([T.StructField("id", T.LongType()), T.StructField("n", T.LongType()), T.StructField("alone", T.LongType()), T.StructField("sig", T.LongType()), T.StructField("tokens", T.ArrayType(T.LongType()))])


def _decide(percent: int):
    """In: all of some slices. Out: the documents whose prefix holds a shared token, tokens rare first."""

    def run(batches):
        names: dict[int, tuple] = {}
        held: dict[int, list] = {}
        for b in batches:
            for name, kind, blob in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), b.column(3), strict=True):
                x = blob.as_py()
                if kind == NAMES:
                    names[name] = tuple(ex.unpack(x, "<i8", "<i8", "<u4"))
                elif kind == HOT_TOKENS:
                    doc, token = ex.unpack(x, "<u2", "<i8")
                    held.setdefault(name, []).append((doc, token, np.full(len(doc), 255, np.uint8)))
                else:
                    a, c, doc, rank, s = ex.unpack(x, "<u4", "<u2", "<u2", "u1", "<i8")
                    held.setdefault(name, []).append((doc, _token(np.full(len(doc), s[0]), _whole(a, c)), rank))
        for name in sorted(held):
            parts = held.pop(name)
            ids, keys, sizes = names[name]
            doc, token, rank = (np.concatenate([p[j] for p in parts]) for j in range(3))
            order = np.lexsort((token, rank, doc))
            doc, token = doc[order], token[order]
            edge = np.flatnonzero(np.append(True, doc[1:] != doc[:-1]))
            rows = []
            for lo, hi in zip(edge, np.append(edge, len(doc))[1:], strict=True):
                d = doc[lo]
                n, t = int(sizes[d]), token[lo:hi]
                alone = n - len(t)
                if alone >= prefix(n, percent):
                    continue
                if alone:  # no other document has this set
                    x = tw.mix(np.array([ids[d], keys[d]], np.int64).view(np.uint64)) * np.array([3, 1], np.uint64)
                else:
                    x = tw.mix(np.sort(t).view(np.uint64)) * np.arange(1, 2 * len(t), 2, dtype=np.uint64)
                rows.append((int(ids[d]), n, alone, int(x.sum().astype(np.int64)), t))
            if rows:
                cols = list(zip(*rows, strict=True))
                lists = pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, cols[4])]), pa.int32()), pa.array(np.concatenate(cols[4])))
                yield pa.RecordBatch.from_arrays([*[pa.array(c, pa.int64()) for c in cols[:4]], lists], names=_SET.names)

    return run


def sets(docs: DataFrame, ngram: int = NGRAM, percent: int = PERCENT, shards: int | None = None) -> DataFrame:
    """(id, n, alone, sig, tokens) of the documents that can have a link."""
    shards = shards or ex.shards_for(docs)
    sent = keyed(docs).mapInArrow(tw.lean(_send(shards, ngram)), _SENT).repartitionById(shards, "part")
    return sent.mapInArrow(tw.lean(_count(shards)), _SENT).repartition(shards, "slice").mapInArrow(tw.lean(_decide(percent)), _SET)


#: Sets of each list that all others of it are compared with in the middle round.
LEADERS = 4


def _pairs(percent: int, mode: str):
    """Candidates among the rows (token, set, n, pos, comp) of some tokens.

    ``near``: neighbours by length. ``lead``: all with the few that have the
    least before the token, if not joined; the text that others were edited
    from is among these. ``every``: all that are not joined.
    """

    def fits(n, m, p, q):
        # m >= n; the pair's first common token bounds what can follow.
        return (n * 100 >= m * percent) & (1 + np.minimum(n - p - 1, m - q - 1) >= least_overlap(n, m, percent))

    def run(batches):
        held_batches = list(batches)
        if not held_batches:
            return
        table = pa.Table.from_batches(held_batches)
        token, rep, n, pos, comp = (np.asarray(table.column(i).combine_chunks()) for i in range(5))
        order = np.lexsort((rep, n, token))
        token, rep, n, pos, comp = (x[order] for x in (token, rep, n, pos, comp))
        found: list[np.ndarray] = []
        if mode == "near":
            ok = (token[1:] == token[:-1]) & fits(n[:-1], n[1:], pos[:-1], pos[1:]) & (rep[1:] != rep[:-1])
            found.append(np.column_stack([rep[:-1][ok], rep[1:][ok]]))
        elif mode == "lead":
            o = np.lexsort((rep, pos, token))
            edge = np.flatnonzero(np.append(True, token[o][1:] != token[o][:-1]))
            size = np.diff(np.append(edge, len(o)))
            for r in range(LEADERS):
                first = edge[size > r + 1] + r
                follow = size[size > r + 1] - r - 1
                i = np.repeat(first, follow)
                j = i + 1 + np.arange(len(i)) - np.repeat(np.cumsum(follow) - follow, follow)
                i, j = o[i], o[j]
                i, j = np.where(n[i] <= n[j], i, j), np.where(n[i] <= n[j], j, i)
                ok = (comp[i] != comp[j]) & fits(n[i], n[j], pos[i], pos[j])
                found.append(np.unique(np.column_stack([rep[i][ok], rep[j][ok]]), axis=0))
        else:
            edge = np.flatnonzero(np.append(True, token[1:] != token[:-1]))
            ends = np.append(edge[1:], len(token))
            many = ends - edge > 1
            held = 0
            for a, e in zip(edge[many], ends[many], strict=True):
                if (comp[a:e] == comp[a]).all():
                    continue
                last = np.searchsorted(n[a:e], n[a:e] * 100 // percent, side="right") + a
                for i in range(a, e - 1):
                    j = np.arange(i + 1, last[i - a])
                    j = j[comp[j] != comp[i]]
                    j = j[fits(n[i], n[j], pos[i], pos[j])]
                    if len(j):
                        found.append(np.column_stack([np.full(len(j), rep[i]), rep[j]]))
                        held += len(j)
                if held > 1 << 20:
                    found, held = [np.unique(np.concatenate(found), axis=0)], 0
        if found:
            x = np.concatenate(found)
            x = np.unique(np.column_stack([x.min(axis=1), x.max(axis=1)]), axis=0)
            for at in range(0, len(x), 1 << 16):
                yield pa.RecordBatch.from_arrays([pa.array(x[at : at + (1 << 16), 0]), pa.array(x[at : at + (1 << 16), 1])], names=["a", "b"])

    return run


def _parts_of(tokens: np.ndarray) -> np.ndarray:
    return np.minimum(255, np.bincount((tw.mix(tokens.view(np.uint64)) >> np.uint64(58)).astype(np.int64), minlength=PARTS)).astype(np.uint8)


def _with_parts(batches):
    for b in batches:
        tokens = b.column(3)
        parts = [_parts_of(np.asarray(t.values)).tobytes() for t in tokens]
        yield pa.RecordBatch.from_arrays([*b.columns, pa.array(parts, pa.binary())], names=["rep", "n", "alone", "tokens", "parts"])


def _suffix(percent: int):
    """Drops pairs whose counts by part cannot add up to the overlap; a full part (255) passes."""

    def run(batches):
        for b in batches:
            n, m = np.asarray(b.column(2)), np.asarray(b.column(3))
            x, y = (np.frombuffer(b"".join(b.column(i).to_pylist()), np.uint8).reshape(-1, PARTS) for i in (4, 5))
            full = ((x == 255) & (y == 255)).any(axis=1)
            low = np.minimum(np.where(x == 255, 1 << 20, x.astype(np.int64)), np.where(y == 255, 1 << 20, y.astype(np.int64))).sum(axis=1)
            keep = pa.array(np.flatnonzero(full | (low >= least_overlap(n, m, percent))))
            yield pa.RecordBatch.from_arrays([b.column(i).take(keep) for i in range(4)], names=["a", "b", "n", "m"])

    return run


def _verified(pairs: DataFrame, of: DataFrame, percent: int) -> DataFrame:
    """The pairs of (a, b) that are similar enough, on whole sets."""
    small = of.select("rep", "n", "parts")
    one = small.select(F.col("rep").alias("a"), F.col("n"), F.col("parts").alias("x"))
    two = small.select(F.col("rep").alias("b"), F.col("n").alias("m"), F.col("parts").alias("y"))
    left = pairs.join(one, "a").join(two, "b").select("a", "b", "n", "m", "x", "y").mapInArrow(_suffix(percent), "a long, b long, n long, m long")
    left = cut(left, "jaccard-filtered")
    ta = of.select(F.col("rep").alias("a"), F.col("tokens").alias("ta"))
    tb = of.select(F.col("rep").alias("b"), F.col("tokens").alias("tb"))
    both = left.join(ta, "a").join(tb, "b").withColumn("o", F.size(F.array_intersect("ta", "tb")).cast("long"))
    return both.filter(100 * F.col("o") >= percent * (F.col("n") + F.col("m") - F.col("o"))).select("a", "b")


def _prepared(docs: DataFrame, ngram: int, percent: int, shards: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The distinct sets, (id, rep) of every document with words, and the prefix tokens of the sets."""
    # A set is named by the least id that has it; copies are linked to that id.
    made = cut(sets(docs, ngram, percent, shards), "jaccard-sets")
    ex.collect_garbage(docs)
    named = made.groupBy("sig", "n", "alone").agg(F.min("id").alias("rep"))
    of = made.join(named.select("sig", "n", "rep"), ["sig", "n"]).filter("id = rep").groupBy("rep", "n", "alone", "sig").agg(F.first("tokens").alias("tokens"))
    of = cut(of.select("rep", "n", "alone", "tokens").mapInArrow(_with_parts, "rep long, n long, alone long, tokens array<long>, parts binary"), "jaccard-of")
    member = cut(made.select("id", "sig", "n").join(named.select("sig", "n", "rep"), ["sig", "n"]).select("id", "rep"), "jaccard-members")
    drop(made)
    shared = F.slice("tokens", F.lit(1), (F.expr(f"n - (n * {percent} + 99) div 100 + 1 - alone").cast("int")))
    posts = of.select("rep", "n", "alone", F.posexplode(shared).alias("i", "token")).select("token", "rep", "n", (F.col("alone") + F.col("i")).alias("pos"))
    return of, member, posts


def links(docs: DataFrame, ngram: int = NGRAM, percent: int = PERCENT, shards: int | None = None) -> DataFrame:
    """(a, b): links between ids that give the same components as all links of similarity percent or more."""
    shards = shards or ex.shards_for(docs)
    of, member, posts = _prepared(docs, ngram, percent, shards)
    copies = member.filter("id != rep").select(F.col("id").alias("a"), F.col("rep").alias("b"))
    tried = cut(posts.withColumn("comp", F.col("rep")).repartition(shards, "token").mapInArrow(tw.lean(_pairs(percent, "near")), "a long, b long").distinct(), "jaccard-near")
    found = cut(_verified(tried, of, percent), "jaccard-links").unionByName(copies)
    for mode in ("lead", "every"):
        ex.collect_garbage(docs)
        comp = components(found)
        seen = posts.join(comp, F.col("rep") == F.col("node"), "left").select("token", "rep", "n", "pos", F.coalesce("least", "rep").alias("comp"))
        more = seen.repartition(shards, "token").mapInArrow(tw.lean(_pairs(percent, mode)), "a long, b long").distinct()
        more = cut(more.join(tried, ["a", "b"], "left_anti"), f"jaccard-{mode}")
        found = cut(_verified(more, of, percent), "jaccard-links").unionByName(comp.select(F.col("node").alias("a"), F.col("least").alias("b")).filter("a != b"))
        tried = tried.unionByName(more)
    return found


def _sizes(ngram: int):
    def run(batches):
        for b in ex.slices(batches, 0):
            doc, _ = tw.shingles(tw.split(b.column(0), tw.SPACED, lower=True), ngram)
            yield pa.RecordBatch.from_arrays([b.column(1), pa.array(np.bincount(doc, minlength=b.num_rows), pa.int64())], names=["id", "n_shingles"])

    return run


def classes(docs: DataFrame, ngram: int = NGRAM, percent: int = PERCENT, shards: int | None = None) -> DataFrame:
    """(node, least) of the documents that have a link."""
    return cut(components(links(docs, ngram, percent, shards)), "jaccard-classes")


def op5_jaccard(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    found = classes(docs)
    rows = keyed(docs).select("text", "id").mapInArrow(tw.lean(_sizes(NGRAM)), "id long, n_shingles long")
    out = ex.meet(rows, found, [("id", "node")], "left").withColumn("c", F.coalesce("least", "id"))
    return out.select(F.when(F.col("id") < NO_ID, F.col("id")).alias("doc_id"), "n_shingles", F.when(F.col("c") < NO_ID, F.col("c")).alias("component_id"))


def pairs(docs: DataFrame, ngram: int = NGRAM, percent: int = PERCENT, shards: int | None = None) -> tuple[DataFrame, DataFrame]:
    """All links between different sets, (a, b) with a < b named by the least id of each set, and (id, rep): whose set is whose.

    Nothing is left out for being joined already, so the work grows with the
    square of a group of near copies; copies are not expanded into pairs.
    """
    shards = shards or ex.shards_for(docs)
    of, member, posts = _prepared(docs, ngram, percent, shards)
    tried = posts.withColumn("comp", F.col("rep")).repartition(shards, "token").mapInArrow(tw.lean(_pairs(percent, "every")), "a long, b long").distinct()
    return _verified(cut(tried, "jaccard-all"), of, percent), member


def link_counts(docs: DataFrame, ngram: int = NGRAM, percent: int = PERCENT, shards: int | None = None) -> DataFrame:
    """(id, n_links): the other documents that each document with a link is linked with, copies included."""
    found, member = pairs(docs, ngram, percent, shards)
    size = member.groupBy("rep").agg(F.count("*").alias("size"))
    ends = found.unionByName(found.select(F.col("b").alias("a"), F.col("a").alias("b")))
    out = ends.join(size.withColumnRenamed("rep", "b"), "b").groupBy(F.col("a").alias("rep")).agg(F.sum("size").alias("others"))
    total = size.join(out, "rep", "left").select("rep", (F.coalesce("others", F.lit(0)) + F.col("size") - 1).alias("n_links"))
    return member.join(total, "rep").filter("n_links > 0").select("id", "n_links")


def kept(docs: DataFrame) -> DataFrame:
    """docs with one document of each class: that of the least id.

    Rows alike in id and text are one document: the least of them stays. An id
    with different texts is no name: its rows are told apart by their texts,
    as rows without an id are.
    """
    said = F.xxhash64(F.coalesce(F.col("text"), F.lit("")))
    ident = F.col("doc_id").cast("long")
    again = docs.select(ident.alias("k"), said.alias("h")).groupBy("k").agg(F.count("*").alias("n"), F.min("h").alias("a"), F.max("h").alias("b")).filter("n > 1 or k is null")
    again = cut(again.select("k", "n", (F.col("a") != F.col("b")).alias("several")), "jaccard-again")
    repeated = not again.filter("n > 1").isEmpty()
    several = again.filter("several and k is not null").select(F.col("k").alias("_jaccard_k"))
    rows = docs.withColumn("_jaccard_h", said.bitwiseAND(F.lit(NO_ID // 2 - 1)) + F.lit(NO_ID))
    if repeated:
        rows = ex.meet(rows.withColumn("_jaccard_i", ident), cut(several.withColumn("_jaccard_s", F.lit(True)), "jaccard-several"), [("_jaccard_i", "_jaccard_k")], "left").drop("_jaccard_k", "_jaccard_i")
        key = F.when(F.col("_jaccard_s"), F.col("_jaccard_h")).otherwise(F.coalesce(ident, F.col("_jaccard_h")))
    else:
        key = F.coalesce(ident, F.col("_jaccard_h"))
    rows = rows.withColumn("_jaccard_id", key)
    found = classes(rows.select(F.when(F.col("_jaccard_id") < NO_ID, F.col("_jaccard_id")).alias("doc_id"), "text"))
    gone = cut(found.filter("node != least").select("node"), "jaccard-gone")
    left = ex.meet(rows, gone, [("_jaccard_id", "node")], "left_anti")
    if not repeated:
        return left.select(*ex.columns(docs.columns))
    # Only ids that occur again need their rows compared.
    many = left.select("_jaccard_id").groupBy("_jaccard_id").count().filter("count > 1").select(F.col("_jaccard_id").alias("_jaccard_m"))
    many = cut(many, "jaccard-many")
    one = ex.meet(left, many, [("_jaccard_id", "_jaccard_m")], "left_anti").select(*ex.columns(docs.columns))
    least = ex.meet(left, many, [("_jaccard_id", "_jaccard_m")], "left_semi").groupBy("_jaccard_id").agg(F.min(F.struct(*ex.columns(docs.columns))).alias("x"))
    return one.union(least.select(*[F.col("x").getField(c).alias(c) for c in docs.columns]))


#: All pairs that share a shingle, and their components.
OP5_SQL = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+'), []) AS w FROM documents),
s AS (
  SELECT DISTINCT doc_id, md5(array_to_string(list_slice(w, i, i + 4), ' ')) AS h
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*)::BIGINT AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS o FROM s a JOIN s b ON a.h = b.h AND a.doc_id < b.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * o >= 80 * (x.n + y.n - o)),
ends AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
walk AS (SELECT doc_id AS node, doc_id AS seen FROM d UNION SELECT walk.node, ends.b FROM walk JOIN ends ON walk.seen = ends.a)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, c.component_id
FROM d LEFT JOIN n USING (doc_id) JOIN (SELECT node, min(seen) AS component_id FROM walk GROUP BY node) c ON c.node = d.doc_id
"""
