"""Clashing names, repeated ids, empty tables and both physical ways of the pipeline's operators."""

from __future__ import annotations

import hashlib
import math
import random
import re
import zlib
from collections import Counter

import pytest
from pyspark.sql import functions as F

from ripplerank.llm import doubling, exchange, jaccard, lm, mixing, mpeg, sharding, winnow
from test_operators import docs, shingle_set, texts

CLASH = "doc_id long, text string, source string, hit string, mix_size string, mix_target string, target string, source_size string, epochs string, end_cell string, `last` string, media string, score string, c0 string, `a.b` string"


def clash(spark, rows=None):
    rows = texts() if rows is None else rows
    return spark.createDataFrame([(i, t, None if i is None else f"s{i % 3}", *["clash"] * 12) for i, t in rows], CLASH)


BENCH = [(1, texts()[10][1]), (2, "w1 W2"), (None, texts()[8][1]), (4, None), (5, ""), (6, texts()[10][1]), (7, "w3"), (8, "w1 w2 w3 w4 w5 w6 w7")]


def hits(spark, block_words):
    bench = spark.createDataFrame(BENCH, "item_id long, text string")
    out = winnow.decontaminate(clash(spark), bench, block_words=block_words)
    assert out.columns == [c for c in clash(spark).columns if c != "hit"] + ["hit"]
    return sorted((str(r["doc_id"]), str(r["text"]), r["hit"]["n_words"], str(r["hit"]["spans"]), str(r["hit"]["items"])) for r in out.collect())


def test_winnowing_by_broadcast_and_by_joins(spark):
    assert hits(spark, 10**6) == hits(spark, 0)
    empty = spark.createDataFrame([], "item_id long, text string")
    for words in (10**6, -1):
        assert winnow.decontaminate(clash(spark), empty, block_words=words).filter(F.size("hit.spans") > 0).count() == 0
        assert winnow.decontaminate(clash(spark, []), empty, block_words=words).count() == 0


def test_mixing_with_clashing_names(spark):
    d = clash(spark)
    out = mixing.mixed(d)
    assert out.columns == d.columns and out.filter("`last` = 'clash' and `a.b` = 'clash'").count() == out.count() > 0
    rows = mixing.mix(d).collect()
    assert len(rows) == d.count() and sum(r["mix_copies"] for r in rows) == out.count() and all(r["mix_size"] >= 0 for r in rows)


def test_kept_documents(spark):
    """Rows alike stay once; an id with different texts loses none of them; near copies of lesser ids go."""
    rnd = random.Random(2)
    long = [" ".join(rnd.choice(["alpha", "beta", "gamma", "delta", "eps", "zeta", "eta"]) + str(rnd.randrange(90)) for _ in range(60)) for _ in range(5)]
    rows = [(1, long[0]), (2, long[0] + " more"), (3, long[1]), (3, long[2]), (3, long[1]), (4, long[2] + " tail"), (5, long[3]), (5, long[3]), (None, long[4]), (None, long[4]), (6, None), (7, "")]
    got = jaccard.kept(clash(spark, rows))
    assert got.columns == clash(spark).columns
    assert sorted((str(r["doc_id"]), r["text"] or "") for r in got.collect()) == sorted([("1", long[0]), ("3", long[1]), ("4", long[2] + " tail"), ("5", long[3]), ("None", long[4]), ("6", ""), ("7", "")])
    assert jaccard.kept(clash(spark, [])).count() == 0


def test_all_links(spark):
    rnd = random.Random(3)
    rows = [(i, t) for i, t in texts() if i is not None][:-1]
    seed = [f"v{rnd.randrange(300)}" for _ in range(80)]
    for i in range(100, 140):
        w = list(seed)
        for _ in range(rnd.randint(0, 3)):
            w[rnd.randrange(80)] = f"z{rnd.randrange(1000)}"
        rows.append((i, " ".join(w)))
    of = {i: shingle_set(t) for i, t in rows}
    linked = {(a, b) for a in of for b in of if a < b and of[a] and 100 * len(of[a] & of[b]) >= 80 * len(of[a] | of[b])}
    found, member = jaccard.pairs(docs(spark, rows), shards=3)
    rep = {r["id"]: r["rep"] for r in member.collect()}
    least = {i: min(j for j in of if of[j] == of[i]) for i in of}
    assert all(rep[i] == least[i] for i in rep)
    assert {(r["a"], r["b"]) for r in found.collect()} == {tuple(sorted((least[a], least[b]))) for a, b in linked if least[a] != least[b]}
    want = {i: sum(i in p for p in linked) for i in of}
    assert {r["id"]: r["n_links"] for r in jaccard.link_counts(docs(spark, rows), shards=3).collect()} == {i: n for i, n in want.items() if n}


def test_payload_columns(spark, tmp_path):
    clash(spark).select("doc_id", "text").write.parquet(f"{tmp_path}/documents.parquet")
    rows = mpeg.op1_mpeg_audio(spark, str(tmp_path)).collect()
    want = {}
    for i, t in texts():
        b = (t or "").encode()
        p = b + bytes(-len(b) % 64 or (64 if not b else 0))
        want.setdefault(str(i), set()).add((len(b), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:])))
    assert len(rows) == len(texts())
    for r in rows:
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) in want[str(r["doc_id"])]
    features: dict = {}
    assert all(features.setdefault(r["payload_sha256"], (r["media_sha256"], r["feature"])) == (r["media_sha256"], r["feature"]) for r in rows)


@pytest.mark.parametrize("small", [True, False])
def test_repeats_by_broadcast_and_by_shuffle(spark, monkeypatch, small):
    monkeypatch.setattr(exchange, "SMALL_BYTES", 1 << 30 if small else -1)
    rows = [(i, t) for i, t in texts() if i is not None and i != 3]
    word, first, split = re.compile(r"[^\x20\x09-\x0D]+"), {}, {}
    for i, t in rows:
        split[i] = word.findall(t or "")
        for j in range(len(split[i]) - 19):
            first.setdefault(tuple(split[i][j : j + 20]), (i, j))
    got = {r["doc_id"]: r["n_removed"] for r in doubling.removed(docs(spark, rows), shards=3).collect()}
    for i, w in split.items():
        assert got[i] == len({p for j in range(len(w) - 19) if first[tuple(w[j : j + 20])] != (i, j) for p in range(j, j + 20)})


def test_empty_tables(spark):
    d = docs(spark, [])
    assert doubling.removed(d).count() == lm.scored(d).count() == sharding.law_rows(d).count() == mpeg.store(d.select("doc_id", "text")).count() == 0


def test_null_and_repeated_ids(spark):
    """Null ids come first; rows alike lose the later words only once."""
    t = " ".join(f"u{i}" for i in range(40))
    rows = [(None, t), (5, t + " x"), (5, "y " + t), (None, None)]
    got = sorted((str(r["doc_id"]), r["n_words"], r["n_removed"]) for r in doubling.removed(docs(spark, rows), shards=2).collect())
    assert [x[1:] for x in got if x[0] == "None"] == [(0, 0), (40, 0)] and [x[1:] for x in got if x[0] == "5"] == [(41, 40), (41, 40)]
    found = {r["node"]: r["least"] for r in jaccard.classes(docs(spark, [(9, t), (9, t + " z"), (None, t), (None, ""), (8, "other words here")]), shards=2).collect()}
    assert found.get(9) == 9 and len({v for v in found.values()}) == 1


def test_very_long_text(spark):
    rnd = random.Random(1)
    w = [f"q{rnd.randrange(5000)}" for _ in range(60_000)]
    rows = [(1, " ".join(w)), (2, " ".join(w[:59_000])), (3, "x" * 3_000_000)]
    assert {r["doc_id"]: r["n_removed"] for r in doubling.removed(docs(spark, rows), shards=2).collect()} == {1: 0, 2: 59_000, 3: 0}
    assert {r["node"]: r["least"] for r in jaccard.classes(docs(spark, rows), shards=2).collect()} == {1: 1, 2: 1}
    bench = spark.createDataFrame([(4, " ".join(w[100:130]))], "item_id long, text string")
    assert {r["doc_id"]: [list(s) for s in r["hit"]["spans"]] for r in winnow.decontaminate(docs(spark, rows).drop("hit"), bench).collect()} == {1: [[100, 130]], 2: [[100, 130]], 3: []}


def test_frequent_pairs_and_kept_model(spark, monkeypatch):
    """Counting a slice's frequent pairs changes no score, and a kept model scores as the one made on the way."""
    rows = [*texts(), *[(200 + i, "a b a b a b c " * 5 + str(i)) for i in range(30)], *[(300, "a b c")] * 3]

    def key(df):
        return sorted((str(r["doc_id"]), r["n_tokens"], r["n_known"], round(r["base_score"], 6), round(r["score"] / r["n_tokens"], 2)) for r in df.collect())

    want = None
    for many in (2, 16, 10**9):
        monkeypatch.setattr(lm, "MANY", many)
        d = docs(spark, rows)
        a, b = key(lm.scored(d, shards=3)), key(lm.scored_by(lm.model(d, shards=3), d))
        assert a == b and want in (None, a)
        want = a
        assert key(lm.scored(d, shards=3, order=3)) == key(lm.scored_by(lm.model(d, shards=3, order=3), d))
    made = lm.model(d, shards=3)
    new = {r["doc_id"]: r["score"] for r in lm.scored_by(made, docs(spark, [(1, "a b a b"), (2, "b b b b"), (3, "never seen")])).collect()}
    assert new[1] > new[2] and all(x < 0 for x in new.values())


def test_levels_until_nothing_repeats(spark):
    """At every level all windows that occur again are found, and the last level is the last with any."""
    rows = [(i, t) for i, t in texts() if i is not None and i not in (3, 16)]
    split = {i: re.findall(r"[^\x20\x09-\x0D]+", t or "") for i, t in rows}
    found = {n: {r["p_id"]: {int(x) for b in r["places"] for x in doubling.from_runs(bytes(b))} for r in df.collect()} for n, df in doubling.levels(docs(spark, rows), first=5, shards=2)}
    n = 5
    while True:
        at: dict[tuple, list] = {}
        for i, w in split.items():
            for j in range(len(w) - n + 1):
                at.setdefault(tuple(w[j : j + n]), []).append((i, j))
        want: dict[int, set] = {}
        for places in at.values():
            if len(places) > 1:
                for i, j in places:
                    want.setdefault(i, set()).add(j)
        if not want:
            assert n not in found and n > 40
            break
        assert found[n] == want
        n *= 2


def test_model_of_order_three(spark, monkeypatch):
    """Scores by brute force; contexts that are one in CONTEXTS tokens are told apart by the word before."""
    monkeypatch.setattr(lm, "CONTEXTS", 60)
    rows = [*texts(), *[(200 + i, "a b a b a b c " * 3 + f"x{i} a b d") for i in range(25)]]
    toks = [[*(w.translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")) for w in re.findall(r"[^\x20\x09-\x0D]+", t or "")), None] for _, t in rows]
    train = [i is None or zlib.crc32(str(i).encode()) % 7 != 2 for i, _ in rows]
    c1, c2, c3 = Counter(), Counter(), Counter()
    for w, use in zip(toks, train, strict=True):
        if use:
            past = ["<s>", "<s>", *w]
            c1.update(w)
            c2.update(zip(past[1:], w))
            c3.update(zip(past, past[1:], w))
    n, v, texts_ = sum(c1.values()), len(c1), sum(train)
    told = {x for x, c in c1.items() if c * 60 >= n and x is not None}
    assert {"a", "b"} <= told and len(told) < 30
    as_pair = Counter()
    for (g, h, _), c in c3.items():
        as_pair[g, h] += c

    def log10(g, h, x):
        p1 = (c1[x] + 1) / (n + v + 1)
        p2 = (c2[h, x] + lm.MASS * p1) / ((texts_ if h == "<s>" else c1[h]) + lm.MASS)
        return math.log10((c3[g, h, x] + lm.MASS3 * p2) / (as_pair[g, h] + lm.MASS3)) if h in told else math.log10(p2)

    want = Counter()
    for (i, _), w in zip(rows, toks, strict=True):
        past = ["<s>", "<s>", *w]
        want[i, len(w), round(sum(map(log10, past, past[1:], w)) / len(w), 2)] += 1
    got = Counter((r["doc_id"], r["n_tokens"], round(r["score"] / r["n_tokens"], 2)) for r in lm.scored(docs(spark, rows), shards=3, order=3).collect())
    assert sum((got & want).values()) >= len(rows) - 2  # two places of a quantised mean
    assert abs(sum(math.exp(math.log(10) * log10("a", "b", x)) for x in c1) + math.exp(math.log(10) * log10("a", "b", "unseen")) - 1) < 1e-9
