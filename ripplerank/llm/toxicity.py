"""Toxicity by the nearest labelled examples.

The examples are labelled texts outside the held-out fold, at most
``MOST_EXAMPLES`` of them. Texts are TF-IDF vectors over all words of the
examples, with document counts over all documents, scaled to length one. A
word that no example has adds to no product and is left out of a text's
length, which divides all its cosines alike.

The search is exact, over a block-max inverted index. Equal vectors are one;
vectors of like direction form a block, which keeps the largest weight of each
word. A text meets the block of its largest bound first, and then only blocks
whose bound, the product with those largest weights, reaches the k-th best so
far: those of other languages rarely do. Within a block the words that most
vectors have are columns of a matrix, the others are posting lists, and the
sum of both in single precision leaves only vectors within its error of the
k-th to be computed in double precision.

Two votes of the k nearest, weighted by cosine, are turned into a chance by
one logistic curve: among all words, and among the words that tell the two
labels apart (the largest chi-square values over the examples), which a few
words in a long text would not move otherwise. If some of the nearest equal
the text, only those vote. The curve is fitted on the examples themselves,
each left out of its own search.

Nulls: a null text is scored as an empty one. A text without any word of the
examples has no neighbours and gets the share of toxic examples among those
that have none either. With no examples every score is 0.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import labelled
from . import words as tw

MOST_EXAMPLES = 20_000
MOST_TERMS = 4096
LEAST_CHI = 24.0
LEAST_DOCS = 4
#: A term makes a label so many times as likely or unlikely as it is anyway, or is not used.
LEAST_LIFT = 3.0
NEIGHBOURS = 15
#: Where the curve is drawn to: a constant, vote and largest cosine over all terms, and the same over the telling ones.
CENTRE = (-4.0, 8.0, 0.0, 8.0, 0.0)
#: About as many examples fit the curve.
MOST_CALIBRATION = 4000
#: So many words that most vectors of a cluster have are columns of its matrix.
HEAD = 512
#: Clusters that the examples' vectors fall into.
CLUSTERS = 8
#: Texts multiplied with a cluster at once.
TEXTS = 64
#: More than single precision can be off by in a cosine.
MARGIN = 1e-4


def term_counts(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, term, count) of the distinct terms of each text."""
    w = tw.split(texts, tw.ALNUM, lower=True)
    doc = w.doc
    bits = np.uint64(max(1, len(texts).bit_length()))
    # One key of the text and the hash's upper bits: a single sort.
    order = np.argsort(doc.astype(np.uint64) << (np.uint64(64) - bits) | w.hash >> bits)
    doc, term = doc[order], w.hash[order]
    edge = np.ones(len(doc), bool)
    edge[1:] = (doc[1:] != doc[:-1]) | (term[1:] != term[:-1])
    at = np.flatnonzero(edge)
    return doc[at], term[at].view(np.int64), np.diff(np.append(at, len(doc)))


def _blobs(values: np.ndarray, edge: np.ndarray) -> pa.Array:
    return pa.Array.from_buffers(pa.binary(), len(edge) - 1, [None, pa.py_buffer((edge * values.itemsize).astype(np.int32)), pa.py_buffer(np.ascontiguousarray(values))])


def _packed(batches):
    """A text's words and their counts as two runs of bytes."""
    for b in batches:
        for lo in range(0, b.num_rows, 512):
            part = b.slice(lo, 512)
            doc, term, count = term_counts(part.column(0))
            edge = np.searchsorted(doc, np.arange(part.num_rows + 1))
            yield pa.RecordBatch.from_arrays([part.column(1), part.column(2), _blobs(term, edge), _blobs(count.astype(np.int32), edge)], names=["doc_id", "toxic", "term", "count"])


def _known(terms: np.ndarray, term: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which of ``term`` are in ``terms``, and the positions of those."""
    if not len(terms):
        return np.zeros(len(term), bool), np.zeros(0, np.int64)
    p = np.minimum(np.searchsorted(terms, term), len(terms) - 1)
    known = terms[p] == term
    return known, p[known]


def _document_counts(shared):
    """(place in the terms, documents) of a partition; place -1 counts its rows."""

    def run(batches):
        terms, rows = shared.value, 0
        seen = np.zeros(len(terms), np.int64)
        for b in batches:
            rows += b.num_rows
            for lo in range(0, b.num_rows, 512):
                seen += np.bincount(_known(terms, term_counts(b.slice(lo, 512).column(0))[1])[1], minlength=len(terms))
        at = np.flatnonzero(seen)
        at, seen = np.append(at, -1), np.append(seen[at], rows)
        for lo in range(0, len(at), 1 << 16):
            yield pa.RecordBatch.from_arrays([pa.array(at[lo : lo + (1 << 16)], pa.int32()), pa.array(seen[lo : lo + (1 << 16)])], names=["place", "docs"])

    return tw.lean(run)


def _runs(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """All places of the runs, one after another."""
    return np.arange(size.sum()) + np.repeat(start - (np.cumsum(size) - size), size)


def clusters(at: np.ndarray, term: np.ndarray, weight: np.ndarray, n: int, terms: int) -> np.ndarray:
    """A cluster for each of n vectors, by their directions over the commonest terms; a vector without any is in the first."""
    common = np.sort(np.argsort(-np.bincount(term, minlength=terms), kind="stable")[:HEAD])
    column = np.full(terms, -1, np.int32)
    column[common] = np.arange(len(common))
    inside = column[term] >= 0
    x = np.zeros((n, max(1, len(common))), np.float32)
    x[at[inside], column[term[inside]]] = weight[inside]
    x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)
    rng, centre, near = np.random.default_rng(11), x[:1], np.full(n, 2.0)
    while len(centre) < min(CLUSTERS, n):  # far vectors are likelier to start a cluster
        near = np.minimum(near, np.maximum(1 - x @ centre[-1], 0))
        if near.sum() < 1e-6:
            break
        centre = np.vstack([centre, x[rng.choice(n, p=near / near.sum())]])
    for _ in range(8):
        of = np.argmax(x @ centre.T, axis=1) if n else np.zeros(0, np.int64)
        sums = np.stack([x[of == c].sum(axis=0) if (of == c).any() else centre[c] for c in range(len(centre))]) if n else centre
        centre = sums / np.maximum(np.linalg.norm(sums, axis=1, keepdims=True), 1e-9)
    return of.astype(np.int16)


class Block:
    """Vectors of one cluster: a matrix of its commonest terms, posting lists of the others."""

    def __init__(self, vectors: np.ndarray, at: np.ndarray, term: np.ndarray, weight: np.ndarray, terms: int):
        """``vectors`` are the cluster's vectors in the index; ``at`` counts within them."""
        self.vectors = vectors
        common = np.sort(np.argsort(-np.bincount(term, minlength=terms), kind="stable")[:HEAD])
        self.column = np.full(terms, -1, np.int16)
        self.column[common] = np.arange(len(common))
        column = self.column[term]
        inside = column >= 0
        self.head = np.zeros((len(vectors), len(common)), np.float32)
        self.head[at[inside], column[inside]] = weight[inside]
        rest = np.flatnonzero(~inside)
        rest = rest[np.argsort(term[rest], kind="stable")]
        self.list_row, self.list_weight = at[rest].astype(np.min_scalar_type(len(vectors))), weight[rest]
        self.lists = np.searchsorted(term[rest], np.arange(terms + 1)).astype(np.int32)

    def rough(self, edge: np.ndarray, p: np.ndarray, w: np.ndarray) -> np.ndarray:
        """Products of texts with the cluster's vectors, in single precision."""
        many, n = len(edge) - 1, len(self.vectors)
        at, column = np.repeat(np.arange(many), np.diff(edge)), self.column[p]
        inside = column >= 0
        dense = np.zeros((many, self.head.shape[1]), np.float32)
        dense[at[inside], column[inside]] = w[inside]
        out = dense @ self.head.T
        rare = np.flatnonzero(~inside)
        start = self.lists[p[rare]]
        size = self.lists[p[rare] + 1] - start
        if size.any():
            post = _runs(start, size)
            key = np.repeat(at[rare] * n, size) + self.list_row[post]
            out += np.bincount(key, np.repeat(w[rare].astype(np.float32), size) * self.list_weight[post], minlength=many * n).reshape(many, n)
        return out


class Index:
    """Unit vectors of the examples, in clusters with the largest weight of every term.

    Equal vectors are held once, with the examples that have them.
    """

    def __init__(self, terms: np.ndarray, idf: np.ndarray, docs: np.ndarray, toxic: np.ndarray, at: np.ndarray, term: np.ndarray, count: np.ndarray, chosen: np.ndarray | None = None, known: tuple | None = None):
        """``at`` and ``term`` are positions in ``docs`` and ``terms``, ordered by both; ``chosen`` are the positions of the telling terms; ``known`` spares what another worker has found."""
        self.terms, self.idf, self.docs, self.toxic = terms, idf, docs, toxic
        weight = (1 + np.log(count.astype(np.float64))) * idf[term]
        weight /= np.sqrt(np.bincount(at, weight * weight, minlength=len(docs)))[at]
        self.row_term, self.row_weight, self.row_count = term.astype(np.int32), weight.astype(np.float32), count.astype(np.min_scalar_type(count.max(initial=0)))
        del weight
        self.rows = np.searchsorted(at, np.arange(len(docs) + 1))
        if known is None:
            run = np.append(np.uint64(0), np.cumsum(tw.mix(term.astype(np.uint64) * np.uint64(1 << 32) + count.astype(np.uint64))))
            _, self.first, self.same = np.unique(run[self.rows[1:]] - run[self.rows[:-1]], return_index=True, return_inverse=True)
            del run
        else:
            self.first, self.same, self.cluster = known
        # The examples of each vector, in order.
        self.members = np.argsort(self.same, kind="stable")
        self.member = np.searchsorted(self.same[self.members], np.arange(len(self.first) + 1))
        size = np.diff(self.rows)[self.first]
        if known is None:
            post = _runs(self.rows[self.first], size)
            self.cluster = clusters(np.repeat(np.arange(len(self.first)), size), self.row_term[post], self.row_weight[post], len(self.first), len(terms))
            del post
        count_of = int(self.cluster.max(initial=0)) + 1
        self.most = np.zeros((len(terms), count_of), np.float32)
        self.blocks = []
        for c in range(count_of):
            vectors = np.flatnonzero(self.cluster == c)
            post = _runs(self.rows[self.first[vectors]], size[vectors])
            t, w = self.row_term[post], self.row_weight[post]
            most = np.zeros(len(terms), np.float32)
            np.maximum.at(most, t, w)
            self.most[:, c] = most
            self.blocks.append(Block(vectors, np.repeat(np.arange(len(vectors)), size[vectors]), t, w, len(terms)))
        #: The same examples over the telling terms alone, and the places there of this index's terms.
        self.telling, self.chosen, self.told = None, chosen, np.full(len(terms), -1, np.int32)
        if chosen is not None:
            self.told[chosen] = np.arange(len(chosen))
            s = self.told[term] >= 0
            self.telling = Index(terms[chosen], idf[chosen], docs, toxic, at[s], self.told[term[s]], count[s])
        self.none_rate, self.curve = 0.0, CENTRE

    def __getstate__(self):
        """What a worker builds the index from again: a fraction of its size."""
        own = self.row_term, self.row_count
        return self.terms, self.idf, self.docs, self.toxic, np.diff(self.rows), [(pa.compress(np.ascontiguousarray(x), "zstd", asbytes=True), x.dtype, x.nbytes) for x in own], self.chosen, (self.first, self.same, self.cluster), self.none_rate, self.curve

    def __setstate__(self, state):
        terms, idf, docs, toxic, size, own, chosen, known, none_rate, curve = state
        term, count = (np.frombuffer(pa.decompress(x, n, "zstd"), kind) for x, kind, n in own)
        self.__init__(terms, idf, docs, toxic, np.repeat(np.arange(len(docs), dtype=np.int32), size), term, count, chosen, known)
        self.none_rate, self.curve = none_rate, curve

    @property
    def row(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.docs)), np.diff(self.rows))

    def vectors(self, doc: np.ndarray, p: np.ndarray, count: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Borders, positions and weights of n texts, from the known terms of each."""
        w = (1 + np.log(count)) * self.idf[p]
        return np.searchsorted(doc, np.arange(n + 1)), p, w / np.sqrt(np.bincount(doc, w * w, minlength=n))[doc]

    def nearest(self, p: np.ndarray, w: np.ndarray, k: int, without: int = -1) -> tuple[np.ndarray, np.ndarray]:
        """The k examples of largest positive cosine, ties by order in the index."""
        return self.search(np.array([0, len(p)]), p, w, k, np.array([without]))[1:]

    def _candidates(self, edge: np.ndarray, p: np.ndarray, w: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(text, vector), in order of texts: among these vectors the k nearest are.

        No vector of a cluster can be nearer than the products with its largest
        weights add up to: clusters whose bound is below the k-th so far are
        passed over.
        """
        many, size = len(edge) - 1, np.diff(edge)
        top = np.zeros((many, len(self.blocks)))
        some = np.flatnonzero(size)
        if len(some):
            top[some] = np.add.reduceat(w[:, None] * self.most[p], edge[some], axis=0)
        least, found = np.zeros(many), []
        kept = np.zeros((many, 0), np.float32)
        home = np.argmax(top, axis=1)
        for late in (False, True):
            for c, block in enumerate(self.blocks):
                which = np.flatnonzero((home != c) & (top[:, c] > 0) & (top[:, c] >= least - MARGIN) if late else (home == c) & (top[:, c] > 0))
                for lo in range(0, len(which), TEXTS):
                    texts = which[lo : lo + TEXTS]
                    post = _runs(edge[texts], size[texts])
                    s = block.rough(np.append(0, np.cumsum(size[texts])), p[post], w[post])
                    best = np.partition(s, s.shape[1] - k, axis=1)[:, s.shape[1] - k :] if s.shape[1] > k else s
                    if kept.shape[1] == 0:
                        kept = np.zeros((many, k), np.float32)
                    kept[texts] = np.sort(np.concatenate([kept[texts], best], axis=1), axis=1)[:, -k:]
                    least[texts] = kept[texts, 0]
                    t, x = np.nonzero(s >= np.maximum(least[texts] - MARGIN, 1e-12)[:, None])
                    found.append((texts[t], block.vectors[x], s[t, x]))
        if not found:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        text, vector, s = (np.concatenate(x) for x in zip(*found, strict=True))
        near = np.flatnonzero(s >= least[text] - MARGIN)
        near = near[np.argsort(text[near], kind="stable")]
        return text[near], vector[near]

    def search(self, edge: np.ndarray, p: np.ndarray, w: np.ndarray, k: int, without: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(text, example, cosine): ``nearest`` of many texts, in order of texts; ``without`` is an example that a text leaves out, or -1."""
        query, out = np.zeros(len(self.terms)), []
        for lo in range(0, len(edge) - 1, 2 * TEXTS):
            cut = edge[lo : lo + 2 * TEXTS + 1]
            part = slice(cut[0], cut[-1])
            # A text left out of its own search may be the only example of its vector.
            text, of = self._candidates(cut - cut[0], p[part], w[part], k if without is None else k + 1)
            if not len(of):
                continue
            own = self.first[of]
            size = self.rows[own + 1] - self.rows[own]
            ends = np.cumsum(size)
            post = _runs(self.rows[own], size)
            term, product = self.row_term[post], self.row_weight[post].astype(np.float64)
            edges = np.append(0, ends)[np.searchsorted(text, np.arange(len(cut)))]
            for i in range(len(cut) - 1):
                if edges[i] < edges[i + 1]:
                    t = p[cut[i] : cut[i + 1]]
                    query[t] = w[cut[i] : cut[i + 1]]
                    product[edges[i] : edges[i + 1]] *= query[term[edges[i] : edges[i + 1]]]
                    query[t] = 0
            cosine = np.add.reduceat(product, ends - size)
            size = np.minimum(np.diff(self.member)[of], k + 1)
            text, best, cosine = np.repeat(text, size), self.members[_runs(self.member[of], size)], np.repeat(cosine, size)
            if without is not None:
                other = best != without[lo + text]
                text, best, cosine = text[other], best[other], cosine[other]
            order = np.lexsort((best, -np.round(cosine, 12), text))
            text = text[order]
            place = np.arange(len(text)) - np.searchsorted(text, text)
            order, text = order[place < k], text[place < k]
            out.append((text + lo, best[order], cosine[order]))
        if not out:
            return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
        return tuple(np.concatenate(x) for x in zip(*out, strict=True))

    def votes(self, text: np.ndarray, best: np.ndarray, score: np.ndarray, n: int) -> np.ndarray:
        """The toxic share of the nearest by cosine, and the largest cosine, for each of n texts."""
        top = np.zeros(n)
        np.maximum.at(top, text, score)
        votes = np.flatnonzero((score >= 1 - 1e-6) | (top[text] < 1 - 1e-6))
        text, best, score = text[votes], best[votes], score[votes]
        total = np.bincount(text, score, minlength=n)
        return np.column_stack([np.bincount(text, score * self.toxic[best], minlength=n) / (total + 0.25), top])

    def judge(self, doc: np.ndarray, p: np.ndarray, count: np.ndarray, n: int, k: int, without: np.ndarray | None = None):
        """Nearest examples of n texts, (text, example, cosine), and the votes over all and over the telling terms."""
        told = self.told[p] >= 0
        near = self.search(*self.vectors(doc, p, count, n), k, without)
        few = self.telling.search(*self.telling.vectors(doc[told], self.told[p[told]], count[told], n), k, without)
        return near, np.hstack([self.votes(*near, n), self.telling.votes(*few, n)])

    def chance(self, votes: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.curve[0] + votes @ np.array(self.curve[1:]), -40, 40)))

    def calibrate(self, at: np.ndarray, term: np.ndarray, count: np.ndarray, k: int) -> None:
        """Fits the curve to examples, each searched without itself; the examples come in order of id, so every n-th is a fair part."""
        chosen = np.arange(0, len(self.docs), max(1, len(self.docs) // MOST_CALIBRATION))
        place = np.full(len(self.docs), -1)
        place[chosen] = np.arange(len(chosen))
        s = place[at] >= 0
        near, votes = self.judge(place[at[s]], term[s], count[s], len(chosen), k, chosen)
        found = np.bincount(near[0], minlength=len(chosen)) > 0
        mark = self.toxic[chosen].astype(float)
        self.none_rate = float((mark[~found].sum() + 0.5) / ((~found).sum() + 10.0))
        y = mark[found]
        if len(set(y.tolist())) < 2:
            return
        x, w = np.column_stack([np.ones(len(y)), votes[found]]), np.array(CENTRE)
        ridge = np.diag([0.01, 0.01, 0.1, 0.01, 0.1])
        for _ in range(60):
            s = 1 / (1 + np.exp(-np.clip(x @ w, -40, 40)))
            w = w - np.linalg.solve((x.T * (s * (1 - s) + 1e-6)) @ x + ridge, x.T @ (s - y) + ridge @ (w - np.array(CENTRE)))
        self.curve = tuple(w)


def _telling(terms: np.ndarray, toxic: np.ndarray, at: np.ndarray, term: np.ndarray) -> np.ndarray:
    """Positions of the terms with the largest chi-square values among those that tell the labels apart."""
    n, n1 = float(len(toxic)), float(toxic.sum())
    n0 = n - n1
    df, a = np.bincount(term, minlength=len(terms)).astype(float), np.bincount(term, toxic[at], minlength=len(terms))
    b, c = df - a, n1 - a
    chi = n * (a * (n0 - b) - b * c) ** 2 / np.maximum(df * (n - df) * n1 * n0, 1e-9)
    lift = a / df / max(n1 / n, 1e-9)
    chosen = np.flatnonzero((df >= LEAST_DOCS) & (chi >= LEAST_CHI) & ((lift >= LEAST_LIFT) | (lift <= 1 / LEAST_LIFT)))
    return np.sort(chosen[np.lexsort((terms[chosen], -chi[chosen]))[:MOST_TERMS]])


def build(docs: DataFrame, labels: DataFrame, most: int = MOST_EXAMPLES, k: int = NEIGHBOURS, seed: int = 23) -> Index | None:
    marks = labelled.training(labels.select(F.col("doc_id").cast("long").alias("doc_id"), "toxic"), "toxic")
    marks = labelled.sample(marks, most, seed)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(marks), "doc_id").select("text", "doc_id", F.col("toxic").cast("int").alias("toxic"))
    got = rows.mapInArrow(tw.lean(_packed), "doc_id long, toxic int, term binary, count binary").toArrow().sort_by("doc_id")
    if not got.num_rows:
        return None
    docs_, first, back = np.unique(np.asarray(got.column("doc_id")), return_index=True, return_inverse=True)
    toxic = np.asarray(got.column("toxic"))[first]
    data, edge = tw.raw(got.column("term"))
    at, term = np.repeat(back.astype(np.int32), np.diff(edge) // 8), data.view(np.int64)
    terms = np.unique(term)
    term = np.searchsorted(terms, term).astype(np.int32)
    del data, edge
    count = tw.raw(got.column("count"))[0].view(np.int32)
    order = np.lexsort((term, at))
    at, term, count = at[order], term[order], count[order]
    del got, order, back
    new = np.flatnonzero(np.append(True, (at[1:] != at[:-1]) | (term[1:] != term[:-1]))) if len(at) else np.zeros(0, np.int64)
    if len(new) < len(at):  # several texts of one id
        at, term, count = at[new], term[new], np.maximum.reduceat(count, new)
    del new
    tw.give_back()
    seen = docs.select("text").mapInArrow(_document_counts(docs.sparkSession.sparkContext.broadcast(terms)), "place int, docs long").groupBy("place").agg(F.sum("docs").alias("docs")).toArrow()
    df = np.zeros(len(terms) + 1)  # the last place is that of -1
    df[np.asarray(seen.column("place"))] = np.asarray(seen.column("docs"))
    idf = np.log((1 + df[-1]) / (1 + df[:-1])) + 1
    index = Index(terms, idf, docs_, toxic, at, term, count, _telling(terms, toxic, at, term))
    index.calibrate(at, term, count, k)
    return index


def _evidence(index: Index | None, near, n: int, most: int) -> pa.Array:
    """The first ``most`` neighbours of each of n texts."""
    text, best, cosine = near if near else (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))
    keep = np.arange(len(text)) - np.searchsorted(text, text) < most
    text, best, cosine = text[keep], best[keep], cosine[keep]
    docs, toxic = (index.docs[best], index.toxic[best]) if index else (best, best)
    rows = pa.StructArray.from_arrays([pa.array(docs, pa.int64()), pa.array(cosine, pa.float64()), pa.array(toxic.astype(np.int32), pa.int32())], names=["doc_id", "cosine", "toxic"])
    return pa.ListArray.from_arrays(pa.array(np.searchsorted(text, np.arange(n + 1)), pa.int32()), rows)


def _score(shared, k: int, evidence: int):
    def run(batches):
        index = shared.value
        for b in batches:
            for lo in range(0, b.num_rows, 512):
                part = b.slice(lo, 512)
                # Equal texts are searched once.
                texts = pc.dictionary_encode(pc.fill_null(part.column(0), ""))
                back, texts = np.asarray(texts.indices), texts.dictionary
                n = len(texts)
                score, near = np.full(n, index.none_rate if index else 0.0), None
                if index and len(index.terms):
                    doc, term, count = term_counts(texts)
                    known, p = _known(index.terms, term)
                    near, votes = index.judge(doc[known], p, count[known], n, k)
                    found = np.bincount(near[0], minlength=n) > 0
                    score[found] = index.chance(votes[found])
                yield pa.RecordBatch.from_arrays([part.column(1), pa.array(score[back]), _evidence(index, near, n, evidence).take(pa.array(back))], names=["doc_id", "score", "evidence"])

    return tw.lean(run)


def scored(docs: DataFrame, index: Index | None, k: int = NEIGHBOURS, evidence: int = 3) -> DataFrame:
    """doc_id, score and the nearest examples of every text."""
    shared = docs.sparkSession.sparkContext.broadcast(index)
    return docs.select("text", F.col("doc_id").cast("long").alias("doc_id")).mapInArrow(_score(shared, k, evidence), "doc_id long, score double, evidence array<struct<doc_id: long, cosine: double, toxic: int>>")


def op10_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = scored(docs, build(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
    return out.select("doc_id", labelled.held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "evidence")
