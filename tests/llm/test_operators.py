"""Operators of the training-data pipeline against brute force on small, awkward tables."""

from __future__ import annotations

import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from ripplerank.llm import doubling, jaccard, labelled, lm, mixing, mpeg, pu, sharding, toxicity, winnow, words, wrapper
from ripplerank.llm.components import components
from ripplerank.llm.trie import EliasFano, Trie

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, `size` string, hit string"
WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def texts() -> list[tuple[int | None, str | None]]:
    rnd = random.Random(7)
    vocab = [f"w{i}" for i in range(400)] + ["é", "Ünder", "a,b", "x"]
    base = [" ".join(rnd.choice(vocab) for _ in range(n)) for n in (0, 1, 3, 4, 5, 19, 20, 21, 60, 120, 200, 90)]
    near = base[9].split()
    near[60] = "changed"
    passage = " ".join(base[10].split()[20:60])
    more = [base[9], base[9], " ".join(near), "Start " + passage + " end", base[8].upper(), "\t \n", "x " * 3000, base[11] + " " + base[11], None, base[5]]
    return [(i, t) for i, t in enumerate(base + more)] + [(None, base[9]), (None, None), (3, base[2])]


def docs(spark, rows=None):
    rows = texts() if rows is None else rows
    return spark.createDataFrame([(i, t, None, None if i is None else f"s{i % 3}", None, "clash", "clash") for i, t in rows], SCHEMA)


def test_words_equal_a_pattern(monkeypatch):
    monkeypatch.setattr(words, "PIECE", 64)
    all_texts = [t for _, t in texts()]
    for kind, pattern in ((words.SPACED, rb"[^\x20\x09-\x0D]+"), (words.ALNUM, rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")):
        w = words.split(pa.array(all_texts), kind, lower=True)
        want = [re.findall(pattern, (t or "").translate(LOWER).encode()) for t in all_texts]
        assert list(w.counts) == [len(x) for x in want]
        flat = [x for d in want for x in d]
        assert [w.text(i).lower() for i in range(len(flat))] == flat
        by: dict[bytes, int] = {}
        assert all(by.setdefault(x, h) == h for x, h in zip(flat, w.hash.tolist(), strict=True))
        assert len(set(by.values())) == len(by)


def test_media_round_trip(spark):
    out = mpeg.store(docs(spark).select("doc_id", "text", "size"))
    for r in out.collect():
        payload = mpeg.padded((r["text"] or "").encode())
        found = mpeg.probe(bytes(r["media"]))
        assert mpeg.decode(bytes(r["media"]), found) == payload and found["bad_checksums"] == 0
        assert found["samples"] == 1152 * found["frames"] and found["table_frames"] == found["frames"]


def test_media_damage():
    s = mpeg.encode(mpeg.padded(random.Random(1).randbytes(9000)))
    at = mpeg.probe(s)["offsets"]
    assert mpeg.probe(s[: at[3] + 40] + s[at[3] + 67 :])["losses"] == 1
    assert mpeg.probe(s[: at[2] + 8] + b"\x01" + s[at[2] + 9 :])["bad_checksums"] == 1
    assert mpeg.probe(None)["frames"] == mpeg.probe(b"\xff" * 400)["frames"] == 0
    assert mpeg.probe(s + b"TAG" + b"title".ljust(125, b"\0"))["tags"]["title"] == "title"


def test_decontamination(spark):
    bench = [(1, texts()[10][1]), (2, "w1 W2"), (None, texts()[8][1]), (4, None), (5, ""), (6, texts()[10][1])]
    got = winnow.decontaminate(docs(spark), spark.createDataFrame(bench, "item_id long, text string"), block_words=60)
    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(LOWER))
    items = [(i, split(t)) for i, t in bench]
    windows = [(i, tuple(w[j : j + min(10, len(w))])) for i, w in items if w for j in range(max(1, len(w) - 9))]
    for r in got.collect():
        w = split(r["text"])
        hit, named = set(), set()
        for i, x in windows:
            for j in range(len(w) - len(x) + 1):
                if tuple(w[j : j + len(x)]) == x:
                    hit |= set(range(j, j + len(x)))
                    named |= {i} - {None}
        h = r[len(r) - 1]
        assert (h["n_words"], sum(e - s for s, e in h["spans"]), set(h["items"])) == (len(w), len(hit), named)


def test_mixing(spark):
    rows = mixing.mix(docs(spark)).collect()
    sizes = Counter()
    for r in rows:
        assert r["mix_size"] == len(WORD.findall(r["text"] or "")) and r["mix_copies"] <= 2
        sizes[r["source"]] += r["mix_size"]
    goal = {r["source"]: r["mix_target"] for r in rows}
    assert abs(sum(goal.values()) - 1.5 * sum(sizes.values())) < 1e-6 and all(goal[s] <= 2 * n + 1e-9 for s, n in sizes.items())
    for s in sizes:
        largest = max(r["mix_size"] for r in rows if r["source"] == s)
        assert abs(sum(r["mix_copies"] * r["mix_size"] for r in rows if r["source"] == s) - goal[s]) <= largest / 2 + 1e-6
    assert mixing.mix(docs(spark, [])).count() == 0
    assert mixing.mixed(docs(spark)).columns == docs(spark).columns


def test_hypergeometric_law(spark):
    n, k, d = 12, 5, 4
    got = Counter(int(r[0]) for r in spark.range(600).select(sharding.hypergeometric(F.lit(n), F.lit(k), F.lit(d), sharding._uniform(3, F.col("id")))).collect())
    for x in range(5):
        p = math.comb(k, x) * math.comb(n - k, d - x) / math.comb(n, d)
        assert abs(got[x] - 600 * p) < 5 * math.sqrt(600 * p * (1 - p)) + 1


def test_sharding(spark):
    rows = sharding.law_rows(docs(spark)).collect()
    assert len(rows) == len(texts())
    sizes = Counter(r["shard"] for r in rows)
    assert max(sizes.values()) - min(sizes.get(s, 0) for s in range(8)) <= 1
    assert all(sorted(r["slot"] for r in rows if r["shard"] == s) == list(range(n)) for s, n in sizes.items())
    assert Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in rows) == Counter((i, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t in texts())


def shingle_set(text):
    w = WORD.findall((text or "").translate(LOWER))
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def test_jaccard(spark):
    rnd = random.Random(3)
    rows = [(i, t) for i, t in texts() if i is not None][:-1]
    seed = [f"v{rnd.randrange(300)}" for _ in range(80)]
    for i in range(100, 160):  # near copies around the threshold
        w = list(seed)
        for _ in range(rnd.randint(0, 3)):
            w[rnd.randrange(80)] = f"z{rnd.randrange(1000)}"
        rows.append((i, " ".join(w)))
    found = {r["node"]: r["least"] for r in jaccard.classes(docs(spark, rows), shards=3).collect()}
    of = {i: shingle_set(t) for i, t in rows}
    parent = {i: i for i in of}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a in of:
        for b in of:
            if a < b and of[a] and 100 * len(of[a] & of[b]) >= 80 * len(of[a] | of[b]) and of[b]:
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    assert {i: found.get(i, i) for i in of} == {i: root(i) for i in of}
    assert jaccard.classes(docs(spark, []), shards=2).count() == 0


def test_components(spark):
    links = [(5, 4), (4, 3), (9, 8), (3, 3), (10, 9), (20, 10), (1, 2)]
    for few in (0, 100):
        got = {r[0]: r[1] for r in components(spark.createDataFrame(links, "a long, b long"), few=few).collect()}
        assert got == {3: 3, 4: 3, 5: 3, 8: 8, 9: 8, 10: 8, 20: 8, 1: 1, 2: 1}


def test_doubling(spark):
    rows = [(i, t) for i, t in texts() if i is not None][:-1]
    got = {r["doc_id"]: r for r in doubling.removed(docs(spark, rows), shards=3).collect()}
    first: dict[tuple, tuple] = {}
    split = {i: WORD.findall(t or "") for i, t in rows}
    for i in sorted(split):
        for j in range(len(split[i]) - 19):
            first.setdefault(tuple(split[i][j : j + 20]), (i, j))
    for i, w in split.items():
        gone = {p for j in range(len(w) - 19) if first[tuple(w[j : j + 20])] != (i, j) for p in range(j, j + 20)}
        kept = " ".join(x for p, x in enumerate(w) if p not in gone)
        assert (got[i]["n_words"], got[i]["n_removed"], bytes(got[i]["kept"])) == (len(w), len(gone), kept.encode())


def test_elias_fano_and_trie():
    rng = np.random.default_rng(2)
    for n, u in ((0, 9), (1, 9), (500, 40), (500, 2**50)):
        v = np.sort(rng.integers(0, u, n))
        e, x = EliasFano.build(v), rng.integers(0, u, 300)
        assert (e[np.arange(n)] == v).all() and (e.successor(x) == np.searchsorted(v, x)).all()
    word = np.sort(rng.choice(10**6, 50, replace=False))
    pairs = np.unique(np.column_stack([rng.integers(0, 50, 400), rng.integers(0, 90, 400)]), axis=0)
    t = Trie.build(word, rng.random(50), pairs[:, 0], pairs[:, 1], rng.random(len(pairs))).mapped()
    assert t.find(word)[1].all() and t.look(pairs[:, 0], pairs[:, 1])[1].all()


def test_language_model(spark):
    rows = texts()
    got = lm.scored(docs(spark, rows), shards=3).collect()
    toks = [[*WORD.findall((t or "").translate(LOWER)), None] for _, t in rows]
    train = [i is None or zlib.crc32(str(i).encode()) % 7 != 2 for i, _ in rows]
    c, p = Counter(), Counter()
    for w, t in zip(toks, train, strict=True):
        if t:
            c.update(w)
            p.update(zip(["<s>", *w[:-1]], w, strict=True))
    n, v = sum(c.values()), len(c)
    seen = lambda h: sum(train) if h == "<s>" else c[h]
    want = Counter()
    for (i, _), w in zip(rows, toks, strict=True):
        base = sum(math.log10((c[x] + 1) / (n + v + 1)) for x in w)
        score = sum(math.log10((p[h, x] + lm.MASS * (c[x] + 1) / (n + v + 1)) / (seen(h) + lm.MASS)) for h, x in zip(["<s>", *w[:-1]], w, strict=True))
        want[i, len(w), sum(c[x] > 0 for x in w), round(base, 4), round(score / len(w), 2)] += 1
    assert Counter((r["doc_id"], r["n_tokens"], r["n_known"], round(r["base_score"], 4), round(r["score"] / r["n_tokens"], 2)) for r in got) == want
    assert all(r["train_tokens"] == n for r in got)


def labelled_docs(spark):
    rnd = random.Random(5)
    vocab = [f"w{i}" for i in range(200)]
    rows, marks = [], []
    for i in range(400):
        bad, toxic = i % 6 == 0, i % 7 == 0
        w = [rnd.choice(vocab) for _ in range(rnd.randint(5, 80))]
        if toxic:
            w[rnd.randrange(len(w))] = rnd.choice(["slur", "curse"])
        rows.append((i, " ".join(x + "***" if bad else x for x in w)))
        if i % 2:
            marks.append((i, int(not bad), int(toxic)))
        elif i % 4 == 0:
            marks.append((i, int(not bad), int(toxic)))
    return docs(spark, [*rows, (None, None), (1000, "")]), spark.createDataFrame([*marks, (None, 1, 1), (3, None, None)], "doc_id long, quality int, toxic int")


def test_quality(spark):
    d, labels = labelled_docs(spark)
    got = pu.scored(d, pu.train(d, labels)).collect()
    right = [(r["score"] >= pu.THRESHOLD) == (r["doc_id"] % 6 != 0) for r in got if r["doc_id"] is not None and r["doc_id"] < 400]
    assert sum(right) > 0.95 * len(right) and all(0 <= r["score"] <= 1 for r in got)
    empty = labels.limit(0)
    assert {r["score"] for r in pu.scored(d, pu.train(d, empty)).collect()} == {0.5}


def test_quality_statistics_cover_all_documents(spark):
    d, labels = labelled_docs(spark)
    seen = pu.described(d)
    rows = seen.toPandas()
    x = np.stack(rows["x"].to_numpy()).astype(np.float32)
    # Cuts: the exact quantile of all rows, up to the width of a bin.
    for j, cuts in enumerate(pu.quantiles(seen)):
        want = np.quantile(x[:, j], sorted(pu.SHARES), method="inverted_cdf")
        assert all(np.min(np.abs(cuts - v)) <= v / 1000 + 1e-30 for v in want)
        assert {int((x[:, j] <= c).sum()) for c in cuts} >= {int((x[:, j] <= c).sum()) for c in want if (x[:, j] <= c * (1 + 1 / 500)).sum() == (x[:, j] <= c).sum()}
    # Shares of rows that reach a score, by the model of the other half.
    steps = pu.Steps(pu.quantiles(seen))
    rnd = np.random.default_rng(1)
    models = [(rnd.normal(size=steps.width), 0.5), (rnd.normal(size=steps.width), -0.5)]
    half = rows["doc_id"].fillna(0).to_numpy().astype(np.int64) % 2
    at = steps(x)
    z = np.array([models[1 - h][0][a].sum() + models[1 - h][1] for h, a in zip(half, at, strict=True)])
    cuts = np.quantile(z, [0.1, 0.5, 0.9])
    got = pu.shares_reaching(seen.withColumn("half", (F.coalesce("doc_id", F.lit(0)) % 2).cast("int")), steps, models, cuts)
    assert np.allclose(got, [(z >= c - 1e-9).mean() for c in cuts], atol=1.5 / len(z))
    # The same model from the descriptions of all rows as from the documents, and the same scores from either.
    a, b = pu.train(d, labels), pu.train(d, labels, seen=seen)
    assert a.prior == b.prior and np.array_equal(a.weights, b.weights)
    key = lambda rows: sorted((r["doc_id"] is None, r["doc_id"] or 0, r["score"]) for r in rows)
    assert key(pu.scores_of(seen, a).collect()) == key(pu.scored(d, a).collect())
    # Bad labels are never used.
    assert np.array_equal(pu.train(d, labels.filter("quality = 1")).weights, a.weights)
    nothing = d.limit(0)
    assert pu.train(nothing, labels).prior == 0.5 and pu.scores_of(pu.described(nothing), a).count() == 0


def test_toxicity(spark):
    d, labels = labelled_docs(spark)
    index = toxicity.build(d, labels)
    got = toxicity.scored(d, index).collect()
    right = [(r["score"] >= 0.5) == (r["doc_id"] % 7 == 0) for r in got if r["doc_id"] is not None and r["doc_id"] < 400 and (r["doc_id"] % 6 or r["doc_id"] % 7)]
    assert sum(right) > 0.95 * len(right)
    dense = np.zeros((len(index.docs), len(index.terms)))
    dense[index.row, index.row_term] = index.row_weight
    q = dense[index.row[0]]
    best = index.nearest(np.flatnonzero(q), q[q > 0], 5)[1]
    assert np.allclose(best, np.sort(dense @ q)[::-1][: len(best)])
    assert toxicity.build(d, labels.limit(0)) is None


def test_toxicity_of_texts_without_telling_words(spark):
    """Every word counts: rare words find the example, document counts are over all documents, and a copy has the label of its original."""
    d, labels = labelled_docs(spark)
    rare = [(k, f"only{k} once{k} never{k} w1 w2") for k in range(500, 540)]
    d = d.unionByName(docs(spark, [*rare, *[(k + 1000, t.upper()) for k, t in rare]]))
    labels = labels.unionByName(spark.createDataFrame([(k, 1, int(k % 2)) for k, _ in rare], "doc_id long, quality int, toxic int"))
    index = toxicity.build(d, labels)
    kept = {k for k, _ in rare} & set(index.docs.tolist())
    got = {r["doc_id"]: r for r in toxicity.scored(d, index).collect()}
    assert len(kept) > 20 and all(got[k + 1000]["evidence"][0]["doc_id"] == k and abs(got[k + 1000]["evidence"][0]["cosine"] - 1) < 1e-6 for k in kept)
    assert all((got[k + 1000]["score"] >= 0.5) == bool(k % 2) for k in kept)
    words_ = {w for k, _ in rare if k in kept for w in (f"only{k}", f"once{k}", f"never{k}")}
    h = words.split(pa.array([" ".join(sorted(words_))]), words.ALNUM, lower=True).hash.view(np.int64)
    assert np.isin(h, index.terms).all()
    n = d.count()
    assert np.allclose(index.idf[np.searchsorted(index.terms, h)], np.log((1 + n) / 3) + 1)


def test_folds(spark):
    r = spark.createDataFrame([(i,) for i in range(50)], "doc_id long").select("doc_id", labelled.held_out(F.col("doc_id")).alias("h")).collect()
    assert all(x["h"] == (zlib.crc32(str(x["doc_id"]).encode()) % 5 == 0) for x in r)


PAGE = '<html><head><title>t</title></head><body><div id="top">Same words here</div><nav><a>m</a></nav><div><article><h1>H{0}</h1><p>first &amp; {0}<p>second   {0}<script>var x="</p>"</script></article></div><div class="comments">c</div><p>Same tail</p></body></html>'


def test_wrapper(spark):
    rows = [(i, "http://a.example/x", PAGE.format(i)) for i in range(5)] + [(9, None, None), (10, "http://b.example", ""), (11, "nonsense", "<p>a<br>b</p><p>c &lt; d")]
    got = {r["page_id"]: r["text"] for r in wrapper.extracted(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[2] == "H2\n\nfirst & 2\n\nsecond 2" and got[9] == got[10] == "" and got[11] == "a b\n\nc < d"
    marks = wrapper.induce([PAGE.format(i).replace("article", "section") for i in range(3)])
    assert wrapper.extract(PAGE.format(1).replace("article", "section"), set(marks)) == "H1\n\nfirst & 1\n\nsecond 1"


def test_pipeline(spark, tmp_path):
    pipeline = pytest.importorskip("corpus_pipeline")
    d, labels = labelled_docs(spark)
    d = d.select("doc_id", "text", "lang", "source", "n_chars")
    d.write.parquet(str(tmp_path / "documents.parquet"))
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([(1, d.filter("doc_id = 1").first()["text"])], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    out = pipeline.run(spark, str(tmp_path)).collect()
    ids = {r["doc_id"] for r in out}
    assert 1 not in ids and sum(i % 6 == 0 for i in ids if i is not None) < 10 and len(ids) > 150
    # Each stage by brute force on what the one before kept.
    kept = d.unionByName(d.limit(0))
    for name, stage in pipeline.STAGES[:-1]:
        kept = pipeline.cut(stage(spark, kept, str(tmp_path)), f"test-{name}")
        assert kept.columns == d.columns, name
        rows = [(r["doc_id"], r["text"]) for r in kept.collect()]
        if name == "near_duplicates":
            sets = [shingle_set(t) for _, t in rows]
            assert not any(a and 100 * len(a & b) >= 80 * len(a | b) for i, a in enumerate(sets) for b in sets[:i])
        if name == "decontamination":
            assert not any(i == 1 for i, _ in rows)
            clean = [i for i, _ in rows]
        if name == "mixture":
            assert {i for i, _ in rows} <= set(clean) and max(Counter(i for i, _ in rows).values()) <= 2
            mixed = Counter(str(i) for i, _ in rows)
    shards = Counter(r["shard"] for r in out)
    assert Counter(str(r["doc_id"]) for r in out) == mixed and max(shards.values()) - min(shards.values()) <= 1
