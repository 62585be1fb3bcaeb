"""The pipeline's stages, each against what it should keep."""

import hashlib
import math
import random
from collections import Counter

import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline as c
from tests.conftest import DATA
from twoscan.llm import simhash, toxicity
from twoscan.llm.components import roots_of
from twoscan.session import stage


def _stay(rows):
    """The rows that stay by brute force: components of texts that share 0.8 of their 5-word shingles, smallest id first."""
    texts = sorted({t or "" for _, t in rows})
    sets = [set(simhash.shingles(t.encode(), 5)) for t in texts]
    a, b = [], []
    for j, right in enumerate(sets):
        for i in range(j):
            both = len(sets[i] & right)
            if 5 * both >= 4 * (len(sets[i]) + len(right) - both) > 0:
                a.append(i)
                b.append(j)
    root = roots_of(np.array(a, int), np.array(b, int), len(texts))
    place, best = {t: i for i, t in enumerate(texts)}, {}
    for i, t in rows:
        key = root[place[t or ""]]
        mine = (i is None, i if i is not None else 0, hashlib.md5((t or "").encode()).digest())
        if key not in best or mine < best[key][0]:
            best[key] = (mine, (i, t))
    return [x for _, x in best.values()]


def test_stages(spark):
    d = f"{DATA}/sf0.01"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    odd = spark.createDataFrame([(None, "words without an id in this text", "en", "src0", 3), (-1, "12345", "en", "src0", 5), (-2, None, None, None, None)], docs.schema)
    now, seen = stage(docs.unionByName(odd), "t"), {}
    for name, step in c.STAGES:
        out = stage(step(spark, now, d), "t")
        seen[name] = (now, out)
        if step is not c.sentencepiece_ids:
            assert out.columns == docs.columns
        now = out
    before, after = seen["language ID"]
    lost = {r["doc_id"] for r in before.join(after, "doc_id", "left_anti").collect()}
    assert {-1, -2} <= lost and len(lost) <= 0.01 * before.count()
    before, after = seen["toxicity"]
    toxic = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    model = toxicity.train(toxicity.labelled(before, spark.read.parquet(f"{d}/labels.parquet")))
    weights, words = dict(zip(model.buckets.tolist(), model.values.tolist())), toxicity.Words()
    plain = lambda t: sum(weights.get(f, 0.0) for f in set(toxicity.features(words(t or "")).tolist())) + model.bias
    least = math.log(0.7 / 0.3)  # the score of 0.7 as a sum of weights
    want = Counter(r["doc_id"] for r in before.collect() if plain(r["text"]) < least)
    assert Counter(r["doc_id"] for r in after.collect()) == want
    gone = {r["doc_id"] for r in before.join(after, "doc_id", "left_anti").collect()}
    assert len(gone) >= 0.8 * sum(toxic.get(r["doc_id"]) == 1 for r in before.collect()) and sum(toxic.get(i) == 0 for i in gone) <= 2
    before, after = seen["SimHash near-dedup"]
    rows = [(r["doc_id"], r["text"]) for r in before.collect()]
    assert Counter((r["doc_id"], r["text"]) for r in after.collect()) == Counter(_stay(rows))
    before, after = seen["mixing sources"]
    words = lambda df: {r[0]: r[1] for r in df.groupBy("source").agg(F.sum(F.size(F.split(F.trim("text"), "\\s+")))).collect()}
    a, b = words(before), words(after)
    assert abs(sum(b.values()) - sum(a.values())) < 0.05 * sum(a.values()) and all(b[s] <= 3.05 * a[s] for s in b)
    before, after = seen["SentencePiece"]
    assert Counter(r[0] for r in before.select("doc_id").collect()) == Counter(r[0] for r in after.select("doc_id").collect())


def test_empty_input(spark, tmp_path):
    for t in ("documents", "labels"):
        spark.read.parquet(f"{DATA}/sf0.001/{t}.parquet").limit(0).write.parquet(str(tmp_path / f"{t}.parquet"))
    assert c.run(spark, str(tmp_path)).count() == 0


def test_near_duplicates_are_verified_by_similarity(spark):
    words = lambda k, n: [f"w{(k * 7919 + i * 104729) % 9973}" for i in range(n)]
    rows = []
    for k in range(12):
        w = words(k, 80)
        # One word changed: 71 of 81 shingles are shared. Every tenth changed: fewer than half.
        rows += [(3 * k, w), (3 * k + 1, w[:40] + ["changed"] + w[41:]), (3 * k + 2, [x if i % 10 else "far" for i, x in enumerate(w)])]
    docs = spark.createDataFrame([(i, " ".join(w), "en", "s", 0) for i, w in rows], "doc_id bigint, text string, lang string, source string, n_chars int")
    kept = {r["doc_id"] for r in c.near_duplicates(spark, docs, "").collect()}
    assert kept == {i for i in range(36) if i % 3 != 1}


def _rows(spark, rows):
    return spark.createDataFrame([(i, t, "en", s, 0) for i, t, s in rows], "doc_id bigint, text string, lang string, source string, n_chars int")


def test_repeated_ids_keep_each_text(spark):
    a, b = (" ".join(f"{x}{i}" for i in range(40)) for x in "ab")
    docs = _rows(spark, [(5, a, "s"), (5, b, "s"), (3, b, "s"), (9, a, "s"), (5, a, "s")])
    assert sorted((r["doc_id"], r["text"]) for r in c.near_duplicates(spark, docs, "").collect()) == [(3, b), (5, a)]


def test_null_ids_are_deduplicated_and_mixed(spark, tmp_path):
    texts = [" ".join(f"{x}{i}" for i in range(40)) for x in "abcdefgh"]
    docs = _rows(spark, [(None, t, "s") for t in texts[:4] * 2] + [(None, texts[4], "s"), (7, texts[4], "s")])
    out = c.near_duplicates(spark, docs, "").collect()
    assert sorted(r["text"] for r in out) == texts[:5] and [r["doc_id"] for r in out if r["text"] == texts[4]] == [7]
    spark.createDataFrame([], "doc_id bigint, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    mixed = c.source_mix(spark, _rows(spark, [(None, t, "p") for t in texts[:4]] + [(i, t, "q") for i, t in enumerate(texts[4:])]), str(tmp_path)).collect()
    # Weights 5 and 2 over 320 words: 228 and 91 words of 160 each, so no source passes once and whole.
    assert sum(r["source"] == "p" for r in mixed) > 4 > sum(r["source"] == "q" for r in mixed)


def test_near_copies_of_a_family_are_found_beyond_their_leader(spark):
    """A family around one text: substituted, cut and extended copies, some alike only to each other; brute force decides."""
    r = random.Random(3)
    base = [f"w{i}" for i in range(150)]
    rows = []
    for i in range(220):
        w = list(base)
        for _ in range(r.randint(0, 9)):
            how, at = r.randrange(4), r.randrange(len(w))
            if how == 0:
                w[at] = f"n{r.randrange(40)}"  # few new words, so that copies share what they add
            elif how == 1:
                del w[at : at + r.randint(1, 6)]
            elif how == 2:
                w[at:at] = [f"x{r.randrange(9)}"] * r.randint(1, 5)
            else:
                w = w[: max(60, len(w) - r.randint(0, 25))]
        rows.append((i, " ".join(w), "s"))
    docs = _rows(spark, rows)
    got = {(x["doc_id"], x["text"]) for x in c.near_duplicates(spark, docs, "").collect()}
    want = set(_stay([(i, t) for i, t, _ in rows]))
    assert got == want and 5 < len(want) < 200


def test_texts_that_no_language_claims_go(spark):
    docs = spark.read.parquet(f"{DATA}/sf0.01/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    odd = ["абвгд ежзик лмнопр стуфх " * 30, "bcdfg hjklm npqrs tvwxz " * 30, "12 34 56", ""]
    rows = spark.createDataFrame([(-1 - i, t, None, "s", 0) for i, t in enumerate(odd)], docs.schema)
    kept = {r["doc_id"] for r in c.language_id(spark, docs.unionByName(rows), "").collect()}
    assert kept == {r["doc_id"] for r in docs.collect()}
