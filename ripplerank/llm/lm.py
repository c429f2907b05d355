"""Language-model scores from Elias-Fano n-gram tries.

The model smooths by Dirichlet: the chance of word w after h is
(c(h w) + M p(w)) / (c(h) + M), where p is the add-one unigram chance. With
``order`` 3, a context that is one in ``CONTEXTS`` tokens or more is told
apart by the word g before it: the chance after g h is (c(g h w) + M' p(w|h))
/ (c(g h) + M'); a rarer one, which says more by itself, is not. For each
context the chances of all words sum to one. The logarithm is a sum of a term
of w and its context, looked up in the trie below w, and a term of the context
itself, which sits with its own count below its last word; so a text's score
is a sum of terms that each belong to one word. The counts of the at most
``CONTEXTS`` frequent contexts are known to all tasks.

Words are dealt to shards of the hash space. All texts, training or not, are
sent there once as packed word and context codes; a shard counts the training
pairs, builds its trie in a memory-mapped file (levels: words, contexts of a
word; pointers monotone; values quantised), looks up every distinct pair, and
returns a partial sum for each text. Nothing is pruned: the tries together
hold every pair of the training texts and grow with them.

A first exchange counts words: it gives the number of tokens and of distinct
ones, and the words that are one in ``HOT`` tokens or more. There are at most
``HOT`` of those; their occurrences are dealt by word and context, so that no
shard grows with a frequent word. A pair that a slice of documents has
``MANY`` times or more is counted in the slice and sent as one fact, and the
places where it occurs wait for its value where the slice's sums are taken, so
that no shard grows with a frequent pair either.

``model`` keeps the tries as a table, a row for each shard, and ``scored_by``
scores any texts with it; ``scored`` is both at once for the texts that the
model is learnt from, in one exchange.

Nulls: a null text is the end token alone. A null id has no remainder, so the
row counts as training text. Rows of one id each count. Extra columns are
dropped. An empty table gives no rows.
"""

from __future__ import annotations

import copy

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import exchange as ex
from . import words as tw
from .labelled import fold
from .scratch import cut
from .trie import Trie

#: Weight of the unigram chances, in tokens; about the best of 2, 8, 32, 100, 300 and 1000 on held-out texts.
MASS = 100.0
HOT = 2000
MANY = 16
#: A context told apart by the word before it is one in so many tokens at least.
CONTEXTS = 20_000
#: Weight of the chances after h in those after g h.
MASS3 = 30.0
SHARD_BYTES = 6 << 20
_END = np.uint64(0xA5B35705E1D2C394)
_BEGIN = np.uint64(0x1F83D9ABFB41BD6B)
_CODE = np.uint64((1 << 40) - 1)

_SENT = T.StructType([T.StructField("part", T.IntegerType()), T.StructField("slice", T.LongType()), T.StructField("kind", T.IntegerType()), T.StructField("blob", T.BinaryType())])
_ARROW = pa.schema([("part", pa.int32()), ("slice", pa.int64()), ("kind", pa.int32()), ("blob", pa.binary())])
_OUT = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def tokens(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Token hashes of each text with an end, their contexts, their texts, and token counts."""
    w = tw.split(texts, tw.SPACED, lower=True)
    n = len(texts)
    ends = w.first[1:] + np.arange(n)
    tok = np.empty(len(w.hash) + n, np.uint64)
    tok[np.arange(len(w.hash)) + w.doc] = w.hash
    tok[ends] = _END
    before = np.roll(tok, 1)
    before[w.first[:-1] + np.arange(n)] = _BEGIN
    counts = w.counts + 1
    return tok, before, np.repeat(np.arange(n), counts), counts


def _spread(h: np.ndarray, shards: int) -> np.ndarray:
    return ((h >> np.uint64(40)) * np.uint64(shards) >> np.uint64(24)).astype(np.int64)


def _count(shards: int):
    def run(batches):
        for b in ex.slices(batches, 0):
            train = np.asarray(b.column(2).cast(pa.uint8())).astype(bool)
            tok, _, doc, _ = tokens(b.column(0))
            word, count = np.unique(tok[train[doc]], return_counts=True)
            cuts = np.searchsorted(_spread(word, shards), np.arange(shards + 1))
            at = np.flatnonzero(np.diff(cuts))
            blobs = [ex.pack(word[cuts[s] : cuts[s + 1]], count[cuts[s] : cuts[s + 1]].astype(np.uint32)) for s in at]
            yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array(np.zeros(len(at), np.int64)), pa.array(np.zeros(len(at), np.int32)), pa.array(blobs, pa.binary())], schema=_ARROW)

    return run


def _vocabulary(batches):
    held = [ex.unpack(x.as_py(), "<u8", "<u4") for b in batches for x in b.column(3)]
    if not held:
        return
    word, count = np.concatenate([x[0] for x in held]), np.concatenate([x[1] for x in held]).astype(np.int64)
    held.clear()
    word, at = np.unique(word, return_inverse=True)
    count = np.bincount(at, count, minlength=len(word)).astype(np.int64)
    # No word that is one in CONTEXTS of all tokens is missed: only the largest of a shard can be.
    top = np.argsort(-count)[:CONTEXTS]
    yield pa.RecordBatch.from_arrays([pa.array([len(word)]), pa.array([int(count.sum())]), pa.array([word[top].view(np.int64)], pa.list_(pa.int64())), pa.array([count[top]], pa.list_(pa.int64()))], names=["v", "n", "words", "counts"])


class Facts:
    """Counts that every shard needs: tokens, distinct tokens, training texts, the hot words and the frequent contexts."""

    def __init__(self, n: int, v: int, texts: int, often: list[tuple[int, int]], order: int = 2):
        self.n, self.v, self.texts, self.order = n, v, texts, order
        hot = [(h, c) for h, c in often if c * HOT >= n]
        code = np.array([h for h, _ in often], np.int64).view(np.uint64) & _CODE if order > 2 else np.zeros(0, np.uint64)
        by = np.argsort(code, kind="stable")
        #: Codes of the contexts told apart, and their counts; the end is no context.
        self.often, self.often_counts = code[by], np.array([c for _, c in often], np.int64)[by] if order > 2 else np.zeros(0, np.int64)
        hot = sorted(hot, key=lambda x: x[0] % (1 << 64))
        self.hot = np.array([h for h, _ in hot], np.int64).view(np.uint64)
        self.counts = np.array([c for _, c in hot], np.int64)
        self.kept = False


def _send(shards: int, shared):
    def run(batches):
        facts: Facts = shared.value
        for b in ex.slices(batches, 0):
            ids = b.column(1)
            train = np.asarray(b.column(2).cast(pa.uint8()))
            tok, before, doc, counts = tokens(b.column(0))
            farther = _farther(before, doc, facts)
            key = np.asarray(b.column(3)).view(np.uint64)
            name = int(tw.mix(np.array([(tw.mix(key + np.arange(len(key), dtype=np.uint64))).sum()], np.uint64))[0] >> np.uint64(1))
            hot = np.isin(tok, facts.hot) if len(facts.hot) else np.zeros(len(tok), bool)
            shard = _spread(np.where(hot, tw.mix(tok ^ tw.mix(before)), tok), shards)
            order = np.lexsort((farther, before & _CODE, tok, shard) if facts.order > 2 else (before & _CODE, tok, shard))
            tok, before, farther, doc, shard = tok[order], before[order], farther[order], doc[order], shard[order]
            cuts = np.searchsorted(shard, np.arange(shards + 1))
            at = np.flatnonzero(np.diff(cuts))
            blobs, few_and_many = [], []
            for s in at.tolist():
                part = slice(cuts[s], cuts[s + 1])
                t, c, f, d = tok[part], before[part] & _CODE, farther[part], doc[part]
                run = np.flatnonzero(np.append(True, (t[1:] != t[:-1]) | (c[1:] != c[:-1]) | (f[1:] != f[:-1])))
                size = np.diff(np.append(run, len(t)))
                often = size >= MANY
                if often.any():
                    whole = np.repeat(often, size)
                    in_train = np.add.reduceat(train[d].astype(np.int64), run)[often]
                    few_and_many.append((s, t[run[often]], c[run[often]], in_train, size[often], d[whole], f[run[often]]))
                    t, c, f, d = t[~whole], c[~whole], f[~whole], d[~whole]
                lead = np.flatnonzero(np.append(True, t[1:] != t[:-1])) if len(t) else np.zeros(0, np.int64)
                of, local = np.unique(d, return_inverse=True)
                _, mt, mc, mn, _, _, mf = few_and_many[-1] if often.any() else (s, t[:0], c[:0], np.zeros(0, np.int64), t[:0], d[:0], f[:0])
                blobs.append(ex.pack(t[lead], np.diff(np.append(lead, len(t))).astype(np.uint32), *_code_parts(c), local.astype(np.uint16), of.astype(np.uint16), train[of], mt, *_code_parts(mc), mn.astype(np.uint32), *((f, mf) if facts.order > 2 else (f[:0], mf[:0]))))
            known = np.asarray(ids.is_valid()).astype(np.uint8)
            held = [np.array([x[0] for x in few_and_many], np.uint32), np.array([len(x[1]) for x in few_and_many], np.uint32), _joined([x[4] for x in few_and_many], np.uint32), _joined([x[5] for x in few_and_many], np.uint16)]
            header = ex.pack(np.asarray(ids.fill_null(0)), known, counts.astype(np.int64), train, *held)
            parts, kinds = [*at.tolist(), name % shards], [0] * len(at) + [1]
            yield pa.RecordBatch.from_arrays([pa.array(parts, pa.int32()), pa.array([name] * len(parts), pa.int64()), pa.array(kinds, pa.int32()), pa.array([*blobs, header], pa.binary())], schema=_ARROW)

    return run


def _farther(before: np.ndarray, doc: np.ndarray, facts: Facts) -> np.ndarray:
    """A code, never 0, of the word before each context that is told apart by it; else 0."""
    out = np.zeros(len(before), np.uint32)
    if facts.order > 2 and len(facts.often):
        code = before & _CODE
        p = np.minimum(np.searchsorted(facts.often, code), len(facts.often) - 1)
        at = np.flatnonzero((facts.often[p] == code) & (before != _BEGIN))
        at = at[at > 0]
        out[at] = (before[at - 1] & np.uint64(0xFFFFFFFF)).astype(np.uint32) | np.uint32(1)
    return out


def _joined(arrays: list[np.ndarray], kind) -> np.ndarray:
    return np.concatenate(arrays).astype(kind) if arrays else np.zeros(0, kind)


def _code_parts(code: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return (code & np.uint64(0xFFFFFFFF)).astype(np.uint32), (code >> np.uint64(32)).astype(np.uint8)


#: A blob of facts: words, their runs, contexts, texts by place among the shard's texts, those texts, if training; then frequent pairs and their training counts; the words before the contexts of both, in order 3.
_FACTS = ("<u8", "<u4", "<u4", "u1", "<u2", "<u2", "u1", "<u8", "<u4", "u1", "<u4", "<u4", "<u4")
#: Of a slice: ids, if they are valid, tokens, if training; then shards with frequent pairs, pairs of each, occurrences of each pair, and their texts.
_HEADER = ("<i8", "u1", "<i8", "u1", "<u4", "<u4", "<u4", "<u2")


def _code(low: np.ndarray, high: np.ndarray) -> np.ndarray:
    return low.astype(np.int64) | high.astype(np.int64) << 32


def _counted(words: np.ndarray, count: np.ndarray, facts: Facts) -> np.ndarray:
    """Training counts of words: those of hot words are known beforehand."""
    if len(facts.hot):
        where = np.minimum(np.searchsorted(facts.hot, words), len(facts.hot) - 1)
        count = np.where(facts.hot[where] == words, facts.counts[where], count)
    return count


def _trie(words: np.ndarray, count: np.ndarray, entries: Entries, weight: np.ndarray, facts: Facts, mass: float) -> Trie:
    """The trie of words with their counts, of pairs and of triples with theirs; only what training has."""
    share = mass * (count + 1) / (facts.n + facts.v + 1)
    in_trie = np.flatnonzero(count > 0)
    place = np.full(len(words), -1)
    place[in_trie] = np.arange(len(in_trie))
    seen3 = np.bincount(entries.of, weight, minlength=len(entries.owner3))
    seen2 = np.bincount(entries.pair_of, seen3, minlength=len(entries.owner2))
    two = np.flatnonzero(seen2 > 0)
    number = np.full(len(entries.owner2), -1)
    number[two] = np.arange(len(two))
    value2 = seen2 + share[entries.owner2]
    three = np.flatnonzero((seen3 > 0) & (entries.farther > 0))
    pair = entries.pair_of[three]
    below = value2[pair] / (_context_counts(entries.context2[pair], facts) + mass)
    return Trie.build(
        (words[in_trie] >> np.uint64(1)).astype(np.int64), np.log10(share[in_trie]), place[entries.owner2[two]], entries.context2[two], np.log10(value2[two]), np.log10(seen2[two] + MASS3),
        number[pair], entries.farther[three].astype(np.int64), np.log10(seen3[three] + MASS3 * below),
    )


def _context_counts(code: np.ndarray, facts: Facts) -> np.ndarray:
    """Training counts of contexts that are told apart."""
    if not len(facts.often):
        return np.zeros(len(code), np.int64)
    return facts.often_counts[np.minimum(np.searchsorted(facts.often, code.astype(np.uint64)), len(facts.often) - 1)]


class Entries:
    """Distinct (word place, context, word before it) of a shard's facts, in order, and the pairs they belong to."""

    def __init__(self, at: np.ndarray, code: np.ndarray, farther: np.ndarray):
        order = np.lexsort((farther, code, at))
        a, c, f = at[order], code[order], farther[order]
        pair = np.append(True, (a[1:] != a[:-1]) | (c[1:] != c[:-1])) if len(a) else np.zeros(0, bool)
        fresh = pair.copy()
        fresh[1:] |= f[1:] != f[:-1]
        #: The entry of each fact.
        self.of = np.empty(len(a), np.int64)
        self.of[order] = np.cumsum(fresh) - 1
        self.owner3, self.farther = a[fresh], f[fresh]
        self.pair_of = (np.cumsum(pair) - 1)[fresh]
        self.owner2, self.context2 = a[pair], c[pair]


def _score_shard(parts: list, facts: Facts, mass: float, kept: bytes | None = None):
    """Partial sums of one shard, a blob for each slice: texts, base, score, known words; then base, score and known of its frequent pairs.

    ``kept`` holds counts and trie of a model learnt before; else it is that of the training texts among these.
    """
    sizes = np.array([len(p[5]) for p in parts])
    base = np.concatenate([[0], np.cumsum(sizes)])
    word = np.concatenate([np.repeat(p[0], p[1].astype(np.int64)) for p in parts])
    code = np.concatenate([*[_code(p[2], p[3]) for p in parts], *[_code(p[8], p[9]) for p in parts]])
    farther = np.concatenate([*[p[11] for p in parts], *[p[12] for p in parts]])
    farther = farther if len(farther) else np.zeros(len(code), np.uint32)
    doc = np.concatenate([p[4].astype(np.int64) + o for p, o in zip(parts, base, strict=False)])
    few, many = len(word), np.array([len(p[7]) for p in parts])
    train = np.concatenate([p[6] for p in parts]).astype(np.int64)
    weight = np.concatenate([train[doc], *[p[10].astype(np.int64) for p in parts]])
    words, at = np.unique(np.concatenate([word, *[p[7] for p in parts]]), return_inverse=True)
    del word
    entries = Entries(at, code, farther)
    del code, farther
    if kept is None:
        count = _counted(words, np.bincount(at, weight, minlength=len(words)), facts)
        trie = _trie(words, count, entries, weight, facts, mass).mapped()
    else:
        trie, count = _opened(kept, words, facts)
    share = mass * (count + 1) / (facts.n + facts.v + 1)
    # Words unknown to training have no place in the trie; the first level keeps what a word has without context.
    found, ok = trie.find((words >> np.uint64(1)).astype(np.int64))
    alone = np.log10(share)
    alone[ok] = trie.value1[found[ok]]
    # Of each pair: its own term, and its term as the context of the next word.
    value, back = alone[entries.owner2], np.full(len(entries.owner2), np.log10(MASS3))
    live = np.flatnonzero(ok[entries.owner2])
    node, hit = trie.pair(found[entries.owner2[live]], entries.context2[live])
    place = np.full(len(value), -1)
    place[live[hit]] = node[hit]
    there = place >= 0
    value[there], back[there] = trie.value2[place[there]], trie.back2[place[there]]
    # Of each triple: its own, or what its pair has, as far as MASS3 goes.
    top = value[entries.pair_of]
    deep = np.flatnonzero(entries.farther > 0)
    if len(deep):
        pair = entries.pair_of[deep]
        top[deep] += np.log10(MASS3) - np.log10(_context_counts(entries.context2[pair], facts) + mass)
        live = deep[place[pair] >= 0]
        node, hit = trie.triple(place[entries.pair_of[live]], entries.farther[live].astype(np.int64))
        top[live[hit]] = trie.value3[node[hit]]
    ends = words == _END
    told = np.zeros(len(words), bool)
    if len(facts.often):
        low = words & _CODE
        told = facts.often[np.minimum(np.searchsorted(facts.often, low), len(facts.often) - 1)] == low
    as_context = np.where(ends, 0.0, np.log10(count + mass))[entries.owner3]
    apart = (told & ~ends)[entries.owner3]
    as_context[apart] = back[entries.pair_of[apart]]
    terms = (top - as_context)[entries.of]
    plain, known = np.log10(count + 1.0)[at], (count > 0)[at]
    n = int(base[-1])
    sums = [np.bincount(doc, x[:few], minlength=n) for x in (plain, terms, known)]
    edge = few + np.concatenate([[0], np.cumsum(many)])
    for i, (p, lo, hi) in enumerate(zip(parts, base[:-1], base[1:], strict=True)):
        x = slice(edge[i], edge[i + 1])
        yield ex.pack(p[5], sums[0][lo:hi], sums[1][lo:hi].astype(np.float32), sums[2][lo:hi].astype(np.uint32), plain[x], terms[x].astype(np.float32), known[x].astype(np.uint8))


def _opened(kept: bytes, words: np.ndarray, facts: Facts) -> tuple[Trie, np.ndarray]:
    """A kept shard's trie, mapped, and the counts that it has of words."""
    named, counts = ex.unpack(kept, "<u8", "<u8", "u1")[:2]
    where = np.minimum(np.searchsorted(named, words), max(0, len(named) - 1))
    count = np.where(named[where] == words, counts[where], 0) if len(named) else np.zeros(len(words), np.int64)
    return Trie.from_bytes(ex.unpack(kept, "<u8", "<u8", "u1")[2].tobytes()), _counted(words, count.astype(np.int64), facts)


def _keep(shared, mass: float):
    """(part, blob): counts and trie of each shard."""

    def run(batches):
        held: dict[int, list] = {}
        for b in batches:
            for i in np.flatnonzero(np.asarray(b.column(2)) == 0):
                p = ex.unpack(b.column(3)[int(i)].as_py(), *_FACTS)
                # Of the occurrences only counts are needed.
                mine = p[6].astype(bool)[p[4]]
                word = np.concatenate([np.repeat(p[0], p[1].astype(np.int64))[mine], p[7]])
                code = np.concatenate([_code(p[2], p[3])[mine], _code(p[8], p[9])])
                farther = np.concatenate([p[11][mine] if len(p[11]) else np.zeros(int(mine.sum()), np.uint32), p[12] if len(p[12]) else np.zeros(len(p[7]), np.uint32)])
                held.setdefault(b.column(0)[int(i)].as_py(), []).append((word, code, farther, np.concatenate([np.ones(int(mine.sum()), np.int64), p[10].astype(np.int64)])))
        for s in sorted(held):
            word, code, farther, weight = (np.concatenate(x) for x in zip(*held.pop(s), strict=True))
            words, at = np.unique(word, return_inverse=True)
            count = np.bincount(at, weight, minlength=len(words)).astype(np.int64)
            trie = _trie(words, _counted(words, count, shared.value), Entries(at, code, farther), weight, shared.value, mass)
            blob = ex.pack(words, count, np.frombuffer(trie.to_bytes(), np.uint8))
            yield pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), pa.array([blob], pa.binary())], names=["part", "blob"])

    return run


def _partial(shared, mass: float):
    def run(batches):
        held: dict[int, list] = {}
        kept: dict[int, bytes] = {}
        for b in batches:
            part, name, kind, blob = (b.column(i) for i in range(4))
            header = pa.array(np.flatnonzero(np.asarray(kind) == 1))
            if len(header):
                yield b.take(header)
            for i in np.flatnonzero(np.asarray(kind) == 0):
                held.setdefault(part[int(i)].as_py(), []).append((name[int(i)].as_py(), blob[int(i)].as_py()))
            for i in np.flatnonzero(np.asarray(kind) == 2):
                kept[part[int(i)].as_py()] = blob[int(i)].as_py()
        for s in sorted(held):
            rows = held.pop(s)
            parts = [ex.unpack(x, *_FACTS) for _, x in rows]
            out = list(_score_shard(parts, shared.value, mass, kept.get(s, _NOTHING) if shared.value.kept else None))
            yield pa.RecordBatch.from_arrays([pa.array([s] * len(rows), pa.int32()), pa.array([n for n, _ in rows], pa.int64()), pa.array(np.zeros(len(rows), np.int32)), pa.array(out, pa.binary())], schema=_ARROW)

    return run


def _total(shared, mass: float):
    """Sums of the partial sums of each slice; its header names the texts."""

    def run(batches):
        facts: Facts = shared.value
        sums: dict[int, np.ndarray] = {}
        heads: dict[int, list[tuple]] = {}
        values: dict[int, list[tuple]] = {}
        for b in batches:
            for part, name, kind, blob in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), b.column(3), strict=True):
                if kind == 1:
                    heads.setdefault(name, []).append(tuple(ex.unpack(blob.as_py(), *_HEADER)))
                else:
                    of, plain, score, known, *more = ex.unpack(blob.as_py(), "<u2", "<f8", "<f4", "<u4", "<f8", "<f4", "u1")
                    x = sums.setdefault(name, np.zeros((3, ex.SLICE)))
                    for j, y in enumerate((plain, score, known)):
                        x[j, of] += y
                    if len(more[0]):
                        values.setdefault(name, []).append((part, more))
        total = np.log10(facts.n + facts.v + 1.0)
        start = np.log10(facts.texts + mass)
        for name, copies in heads.items():
            shard, pairs, size, doc = copies[0][4:]
            edge, places = np.append(0, np.cumsum(pairs, dtype=np.int64)), np.append(0, np.cumsum(size, dtype=np.int64))
            for part, more in values.pop(name, ()):
                i = int(np.searchsorted(shard, part))
                a, e = edge[i], edge[i + 1]
                of = doc[places[a] : places[e]]
                for j, y in enumerate(more):
                    sums[name][j] += np.bincount(of, np.repeat(y.astype(np.float64), size[a:e]), minlength=ex.SLICE)
            for ids, valid, counts, train, *_ in copies:  # equal slices share a name and sum alike
                x = sums[name][:, : len(ids)] / len(copies)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(ids, mask=valid == 0), pa.array(train == 0), pa.array(counts), pa.array(np.round(x[2]).astype(np.int64)), pa.array(np.full(len(ids), facts.n)), pa.array(x[0] - counts * total), pa.array(x[1] - start)],
                    names=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"],
                )

    return run


_NOTHING = ex.pack(np.zeros(0, np.uint64), np.zeros(0, np.int64), np.frombuffer(Trie.build(*[np.zeros(0, np.int64)] * 5).to_bytes(), np.uint8))


def _rows(docs: DataFrame) -> DataFrame:
    text, ident = F.coalesce(F.col("text"), F.lit("")), F.col("doc_id").cast("long")
    return docs.select(text.alias("text"), ident.alias("id"), F.coalesce(fold(ident, 7) != 2, F.lit(True)).alias("train"), F.xxhash64(text, ident).alias("key"))


def _facts(rows: DataFrame, shards: int, order: int) -> Facts:
    vocabulary = cut(rows.mapInArrow(tw.lean(_count(shards)), _SENT).repartitionById(shards, "part").mapInArrow(_vocabulary, "v long, n long, words array<long>, counts array<long>"), "lm-words")
    v, n = vocabulary.agg(F.coalesce(F.sum("v"), F.lit(0)), F.coalesce(F.sum("n"), F.lit(0))).first()
    often = F.filter(F.arrays_zip("words", "counts"), lambda x: x["counts"] * CONTEXTS >= n)
    often = vocabulary.select(F.explode(often).alias("x")).select("x.words", "x.counts").collect()
    ends = [c for w, c in often if np.int64(w).view(np.uint64) == _END]
    texts = ends[0] if ends else rows.filter("train").count()
    ex.collect_garbage(rows)
    return Facts(int(n), int(v), int(texts), [(r[0], r[1]) for r in often], order)


def _shards(docs: DataFrame) -> int:
    return int(max(ex.shards_for(docs), min(1 << 20, ex.size_of(docs) // SHARD_BYTES)))


def scored(docs: DataFrame, mass: float = MASS, shards: int | None = None, order: int = 2) -> DataFrame:
    """Scores of every text by the model of the training texts (remainder by 7 is not 2)."""
    shards, rows = shards or _shards(docs), _rows(docs)
    shared = docs.sparkSession.sparkContext.broadcast(_facts(rows, shards, order))
    sent = rows.mapInArrow(tw.lean(_send(shards, shared)), _SENT).repartitionById(shards, "part")
    sums = sent.mapInArrow(tw.lean(_partial(shared, mass)), _SENT)
    return sums.repartition(shards, "slice").mapInArrow(_total(shared, mass), _OUT)


class Model:
    """What all shards need to know, and a table (part, blob) with the counts and the trie of each."""

    def __init__(self, facts: Facts, tries: DataFrame, shards: int, mass: float):
        self.facts, self.tries, self.shards, self.mass = facts, tries, shards, mass


def model(docs: DataFrame, mass: float = MASS, shards: int | None = None, order: int = 2) -> Model:
    """The model of the training texts, written to the shared folder."""
    shards, rows = shards or _shards(docs), _rows(docs)
    facts = _facts(rows, shards, order)
    shared = docs.sparkSession.sparkContext.broadcast(facts)
    sent = rows.filter("train").mapInArrow(tw.lean(_send(shards, shared)), _SENT).repartitionById(shards, "part")
    return Model(facts, cut(sent.mapInArrow(_keep(shared, mass), "part int, blob binary"), "lm-tries"), shards, mass)


def scored_by(made: Model, docs: DataFrame) -> DataFrame:
    """Scores of texts by a kept model; each shard's trie goes to the task that has the shard's facts, which maps it."""
    facts = copy.copy(made.facts)
    facts.kept = True
    shared = docs.sparkSession.sparkContext.broadcast(facts)
    tries = made.tries.select("part", F.lit(0).cast("long").alias("slice"), F.lit(2).alias("kind"), "blob")
    sent = _rows(docs).mapInArrow(tw.lean(_send(made.shards, shared)), _SENT).unionByName(tries).repartitionById(made.shards, "part")
    return sent.mapInArrow(tw.lean(_partial(shared, made.mass)), _SENT).repartition(made.shards, "slice").mapInArrow(_total(shared, made.mass), _OUT)


def op6_lm(spark, sf_dir: str) -> DataFrame:
    return scored(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"), order=3)
