"""Operators for training data against brute force, with nulls, ties, repeats, long texts, empty tables and clashing names."""

import hashlib
import math
import random
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from tests.conftest import DATA
from twoscan.llm import backoff, gif, langid, mixing, pieces, preferences, queries, simhash, smallworld, toxicity, urls
from twoscan.llm.components import connected_components, roots_of

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint, fp string, lang_pred int, size string, rep string, block string"


def odd_docs(spark, rows):
    """Documents with nulls everywhere, an empty, a blank and a very long text, repeated rows, and clashing column names."""
    long_ = "lorem ipsum dolor " * 30_000
    odd = [(None, None, None, None), (None, "no id here", "en", "a"), (901, None, "en", "a"), (902, "", None, None), (903, " \n\t ", "en", None), (904, long_, "en", "a"), (905, "twice", "en", "b"), (905, "twice", "en", "b"), (906, "1234 !!", "de", "b")]
    return spark.createDataFrame([(i, t, lang, s, None, "x", 1, "y", "z", "w") for i, t, lang, s in [*rows, *odd]], DOCS)


def small(spark, table="documents"):
    return spark.read.parquet(f"{DATA}/sf0.001/{table}.parquet")


# Components ----------------------------------------------------------------------------------------------------------


def test_components_against_union_find(spark):
    r = random.Random(4)
    edges = [(r.randrange(400), r.randrange(400)) for _ in range(260)] + [(0, i) for i in range(1000, 1300)] + [(5, 5)]
    got = {x["node"]: x["component"] for x in connected_components(spark.createDataFrame(edges, "u bigint, v bigint")).collect()}
    a, b = np.array(edges).T
    root = roots_of(a, b, 1300)
    linked = {x for e in edges if e[0] != e[1] for x in e}
    assert got == {int(x): int(root[x]) for x in linked}
    chain = spark.createDataFrame([(i, i + 1) for i in range(60)], "u bigint, v bigint")
    assert {x["component"] for x in connected_components(chain).collect()} == {0}
    assert connected_components(spark.createDataFrame([], "u bigint, v bigint")).count() == 0


# SimHash (9) ---------------------------------------------------------------------------------------------------------


def plain_fingerprint(text):
    words = (text or "").encode().lower().split()
    grams = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
    hashes = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes)) if hashes else 0


def brute_groups(prints, limit=2):
    codes = np.array(prints, np.uint64)
    a, b = [], []
    for i in range(len(codes)):
        near = np.flatnonzero(np.bitwise_count(codes ^ codes[i]) <= limit)
        a += [i] * len(near)
        b += near.tolist()
    return roots_of(np.array(a), np.array(b), len(codes))


def test_fingerprint_is_the_contract():
    for t in ("", "  ", "One", "a B c", "a b c d e f g", "Ä ö É x\x0by\x0cz", "x y z", "w " * 500):
        assert simhash.fingerprint(t.encode()) == plain_fingerprint(t)


def test_gray_tree_finds_all_close_codes():
    r = np.random.default_rng(5)
    base = r.integers(0, 1 << 63, 300, dtype=np.uint64)
    near = base ^ (np.uint64(1) << r.integers(0, 64, 300).astype(np.uint64)) ^ (np.uint64(1) << r.integers(0, 64, 300).astype(np.uint64))
    codes = np.unique(np.concatenate((base, near)))
    rank = codes.copy()
    for s in (1, 2, 4, 8, 16, 32):
        rank ^= rank >> np.uint64(s)
    codes = codes[np.argsort(rank)]
    got = {(int(i), int(j)) for q, n in simhash.GrayTree(codes).within(codes, 2, block=64) for i, j in zip(q, n)}
    want = {(i, j) for i in range(len(codes)) for j in range(len(codes)) if int(codes[i] ^ codes[j]).bit_count() <= 2}
    assert got == want


def test_simhash_groups_equal_brute_force(spark):
    real = [(r["doc_id"], r["text"], "en", "s") for r in small(spark).collect()]
    docs = odd_docs(spark, real)
    rows = simhash.near_duplicates(docs, rows=16).collect()
    assert len(rows) == docs.count()
    ids, prints = [r["doc_id"] for r in rows], [r["fp"] & (2**64 - 1) for r in rows]
    want = Counter((r["doc_id"], plain_fingerprint(r["text"])) for r in docs.select("doc_id", "text").collect())
    assert Counter(zip(ids, prints)) == want
    root = brute_groups(prints)
    for g in set(root.tolist()):
        members = [i for i in range(len(ids)) if root[i] == g]
        least = min((ids[i] for i in members if ids[i] is not None), default=None)
        assert {rows[i]["component_id"] for i in members} == {least}
    assert simhash.near_duplicates(docs.limit(0)).count() == 0


# Language ID (10) ----------------------------------------------------------------------------------------------------


def test_languages_of_held_out_documents(spark):
    docs = spark.read.parquet(f"{DATA}/sf0.01/documents.parquet")
    model = langid.train(docs.where(langid.fold_of("doc_id", 4) != 2))
    got = langid.predict(docs.where(langid.fold_of("doc_id", 4) == 2), model).select("lang", "lang_pred", "lang_score").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in got) >= 0.97 * len(got)
    assert all(0 <= r["lang_score"] <= 1 for r in got)


def test_bloom_filter_misses_no_member_and_corrects_chance():
    r = np.random.default_rng(1)
    sets = {name: r.integers(0, 1 << 63, 3000, dtype=np.uint64) for name in ("a", "b", "c")}
    f = langid.LanguageFilter.build(sets, "a", bits=14)
    for i, name in enumerate("abc"):
        assert ((f.languages_of(sets[name]) >> i) & 1).all()
    others = r.integers(0, 1 << 63, 50_000, dtype=np.uint64)
    for i in range(3):
        assert abs(np.mean((f.languages_of(others) >> i) & 1) - f.chance[i]) < 0.01


def test_language_edge_cases(spark):
    docs = odd_docs(spark, [(i, "the cat sat on the mat and the dog" if i % 2 else "der hund und die katze sind im haus", "en" if i % 2 else "de", "s") for i in range(40)])
    model = langid.train(docs, min_count=1)
    got = {(r["doc_id"], r["text"]): r for r in langid.predict(docs, model).collect()}
    assert got[901, None]["lang_pred"] == got[902, ""]["lang_pred"] == got[906, "1234 !!"]["lang_pred"] == "und"
    assert got[None, "no id here"]["lang_pred"] in ("en", "de") and got[1, "the cat sat on the mat and the dog"]["lang_pred"] == "en"
    assert "lang_pred" in docs.columns and langid.predict(docs, model).count() == docs.count()
    none = langid.train(docs.limit(0))
    assert {r[0] for r in langid.predict(docs, none).select("lang_pred").collect()} == {"und"}
    assert langid.predict(docs.limit(0), model).count() == 0


def plain_grams(text):
    """N-grams of the lower-cased words with a blank at either end, by plain slicing."""
    words = "".join(c.lower() if c.isalpha() and len(c.lower()) == 1 else c if c.isalpha() else " " for c in text).split()
    line = " " + " ".join(words) + " "
    out = Counter()
    for n in langid.ORDERS:
        for i in range(len(line) - n + 1):
            if " " not in line[i + 1 : i + n - 1]:
                out[line[i : i + n]] += 1
    return out


def test_ngrams_equal_plain_slices():
    r = random.Random(5)
    texts = ["", "a", "Élan vital, ÜBER 12 alle!", "x" * 50, " two  blanks ", *("".join(r.choice("abÀé .1") for _ in range(r.randint(0, 60))) for _ in range(200))]
    h, owner, lettered = langid.grams(texts)
    for i, t in enumerate(texts):
        want = sorted(plain_grams(t).values())
        got = sorted(Counter(h[owner == i].tolist()).values())
        assert got == want or not want, t
        assert lettered[i] == any(c.isalpha() for c in t)


def test_runs_without_blanks_are_cut_without_loss():
    r = np.random.default_rng(1)
    for text, limit in (("".join(r.choice(list("abcdefghijkl"), 70_000)), 3000), ("ab" * 40 + " cd" + "xyz" * 30, 7), ("é" * 25, 10)):
        cut = Counter()
        for _, part in langid.pieces([text, None, "zz top", text], limit):
            cut += Counter(langid.grams(part)[0].tolist())
        whole = Counter(langid.grams([text])[0].tolist())
        assert cut == whole + whole + Counter(langid.grams(["zz top"])[0].tolist())


def test_decision_equals_counts_in_sets():
    """With a filter so sparse that nothing collides, hits are memberships in plain sets."""
    r = random.Random(2)
    word = lambda letters: "".join(r.choice(letters) for _ in range(5))
    known = {"a": [word("abcdef") for _ in range(40)], "b": [word("defghi") for _ in range(40)], "c": [word("xyz") for _ in range(40)]}
    sets = {k: set(langid.grams([" ".join(v)])[0].tolist()) for k, v in known.items()}
    f = langid.LanguageFilter.build({k: np.array(sorted(v), np.uint64) for k, v in sets.items()}, "a", bits=23)
    texts = [" ".join(r.choice(known[r.choice("abc")]) for _ in range(r.randint(1, 12))) for _ in range(200)] + ["", "123", None, "qqqq wwww"]
    said, score, claimed = f.decide(texts)
    for t, s, x, y in zip(texts, said, score, claimed):
        h = langid.grams([t])[0].tolist()
        hits = {k: sum(g in v for g in h) for k, v in sets.items()}
        if not any(c.isalpha() for c in t or ""):
            assert (s, x, y) == ("und", 0, 0)
        elif not any(hits.values()):
            assert s == "a" and x == 0
        else:
            best = max(hits.values())
            assert s in [k for k in hits if hits[k] >= best - 1] and abs(x - best / sum(hits.values())) < 0.01 and abs(y - best / len(h)) < 0.01


def test_language_query_keeps_its_contract(spark):
    d = f"{DATA}/sf0.001"
    rows = {r["doc_id"]: r for r in spark.read.parquet(f"{d}/documents.parquet").collect()}
    got = queries.op10_bloom_languages(spark, d).collect()
    assert len(got) == len(rows)
    for r in got:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) and 0 <= r["score"] <= 1
        assert r["lang_pred"] in {"en", "fr", "de", "es", "und"}
        assert (r["lang_pred"] == "und") == (not any(c.isalpha() for c in rows[r["doc_id"]]["text"] or ""))


def test_training_sample_stays_bounded_by_ids_and_rows(spark):
    """A row that stands 3,000 times, and an id that stands on 300 texts, are no more than one row and one text each."""
    rows = [(7, "the same words again and again", "en")] * 3000 + [(8, f"text number {i} of one id", "en") for i in range(300)] + [(i, f"der hund {i}", "de") for i in range(100, 160)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    model = langid.train(docs, rows_per_language=30, min_count=1)
    assert set(model.languages) == {"en", "de"}
    labels = spark.createDataFrame([(8, 1), (7, 0)], "doc_id bigint, toxic int")
    assert toxicity.labelled(docs, labels).count() == 2


def test_cutting_long_texts_changes_no_count():
    text = "alpha beta gamma delta " * 500
    parts = [p for _, ps in langid.pieces([text], limit=997) for p in ps]
    assert "".join(parts) == text and len(parts) > 5
    cut = sum((Counter(langid.grams([p])[0].tolist()) for p in parts), Counter())
    assert cut == Counter(langid.grams([text])[0].tolist())


# Toxicity (6) --------------------------------------------------------------------------------------------------------


def test_toxicity_on_held_out_documents(spark):
    docs, labels = (spark.read.parquet(f"{DATA}/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    fold = langid.fold_of("doc_id", 3)
    model = toxicity.train(toxicity.labelled(docs, labels.where(fold != 1)))
    assert 0 < len(model.buckets) < 5000
    got = toxicity.score(docs.join(labels, "doc_id").where(fold == 1), model).select("toxic", "tox_score").collect()
    assert all(0 <= r["tox_score"] <= 1 for r in got)
    caught = [r["tox_score"] >= 0.7 for r in got if r["toxic"] == 1]
    clean = [r["tox_score"] >= 0.7 for r in got if r["toxic"] == 0]
    assert np.mean(caught) > 0.7 and np.mean(clean) < 0.01


def test_toxicity_edge_cases(spark):
    docs = odd_docs(spark, [(i, f"{'awful' if i % 3 == 0 else 'lovely'} day number {'xyz'[i % 3]} here", "en", "s") for i in range(90)])
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(90)] + [(None, 1), (5, None)], "doc_id bigint, toxic int")
    model = toxicity.train(toxicity.labelled(docs, labels), l1=1.0)
    got = toxicity.score(docs, model)
    assert got.count() == docs.count()
    by = {r["doc_id"]: r["tox_score"] for r in got.where("doc_id < 90").collect()}
    assert min(by[i] for i in range(0, 90, 3)) > 0.7 > 0.3 > max(by[i] for i in range(1, 90, 3))
    assert got.where("doc_id = 901 OR doc_id = 902").select("tox_score").distinct().count() == 1
    alone = toxicity.train(toxicity.labelled(docs, labels.where("toxic = 7")))
    assert toxicity.score(docs, alone).agg(F.max("tox_score")).first()[0] < 1e-12
    assert toxicity.score(docs.limit(0), model).count() == 0


def plain_ftrl(rows, y, alpha, beta, l1, epochs, seed):
    """Per-coordinate proximal steps with dictionaries, as in the published update rules."""
    z, n = {}, {}
    share = sum(y) / len(y)
    bias, bias_n = math.log(share / (1 - share)), 0.0
    order = np.random.default_rng(seed)

    def weight(f):
        zz = z.get(f, 0.0)
        return 0.0 if abs(zz) <= l1 else -(zz - math.copysign(l1, zz)) / ((beta + math.sqrt(n[f])) / alpha)

    for _ in range(epochs):
        for i in order.permutation(len(rows)):
            p = 1 / (1 + math.exp(-(sum(map(weight, rows[i])) + bias)))
            g = p - y[i]
            for f in rows[i]:
                w, old = weight(f), n.get(f, 0.0)
                sigma = (math.sqrt(old + g * g) - math.sqrt(old)) / alpha
                z[f] = z.get(f, 0.0) + g - sigma * w
                n[f] = old + g * g
            bias_n += g * g
            bias -= 0.1 * g / (1 + math.sqrt(bias_n))
    return {f: weight(f) for f in z if weight(f)}, bias


def test_training_equals_plain_steps():
    r = np.random.default_rng(3)
    rows = [np.unique(r.integers(0, 60, r.integers(0, 12))).astype(np.int32) for _ in range(300)]
    y = np.array([float(5 in x or 9 in x) for x in rows])
    got = toxicity.ftrl(rows, y, alpha=1.5, beta=1.0, l1=2.5, epochs=3, seed=4)
    want, bias = plain_ftrl([x.tolist() for x in rows], y, 1.5, 1.0, 2.5, 3, 4)
    assert got.buckets.tolist() == sorted(want) and np.allclose(got.values, [want[f] for f in sorted(want)]) and abs(got.bias - bias) < 1e-9
    assert len(want) < 40 and want[5] > 0 and want[9] > 0  # L1 leaves most features out
    few, many = (toxicity.ftrl(rows * k, np.tile(y, k)) for k in (1, 4))  # the default L1 follows the rows
    assert len(few.buckets) and len(many.buckets)


def test_features_are_words_beginnings_pairs_and_skips():
    words = toxicity.Words(most=6)
    text = "One two, three! two Éléphants éléphant"
    tokens = ["one", "two", "three", "two", "éléphants", "éléphant"]
    for _ in range(3):  # the table of six words overflows and starts anew
        h, stems = words(text)
        assert h.tolist() == [toxicity._hash(w) for w in tokens]
        assert stems.tolist() == [toxicity._hash(w[:4] + "*") if len(w) > 4 else 0 for w in tokens]
        words("four five six seven")
        words(" ".join(f"w{i}" for i in range(3)))
    assert len(toxicity.features(words(text))) == 6 + 3 + 5 + 4
    assert stems[4] == stems[5] and len(toxicity.features(words(""))) == 0
    assert words("a b c d e f g h i").shape == (2, 9)


def test_scores_equal_a_plain_dot_product(spark):
    docs = odd_docs(spark, [(r["doc_id"], r["text"], "en", r["source"]) for r in small(spark).collect()])
    words = toxicity.Words()
    some = np.unique(np.concatenate([toxicity.features(words(t or "")) for _, t in docs.select("doc_id", "text").collect()]))[::7]
    model = toxicity.SparseWeights(some.astype(np.int64), np.random.default_rng(1).normal(size=len(some)) / 40, -1.5)
    weights = dict(zip(model.buckets.tolist(), model.values.tolist()))
    for r in toxicity.score(docs, model).select("text", "tox_score").collect():
        total = sum(weights.get(f, 0.0) for f in set(toxicity.features(words(r["text"] or "")).tolist())) - 1.5
        assert abs(r["tox_score"] - 1 / (1 + math.exp(-total))) < 1e-5


def test_toxicity_query_keeps_its_contract(spark):
    d = f"{DATA}/sf0.01"
    labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    got = queries.op6_ftrl_toxicity(spark, d).collect()
    assert len(got) == spark.read.parquet(f"{d}/documents.parquet").count()
    for r in got:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1)
        assert 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.7)
    held = [r for r in got if r["held_out"] and r["doc_id"] in labels]
    toxic = [r["predicted"] for r in held if labels[r["doc_id"]] == 1]
    # 33 toxic documents to learn from; some of the 18 are toxic by words that none of those holds.
    assert sum(toxic) >= 0.65 * len(toxic) and sum(r["predicted"] for r in held if labels[r["doc_id"]] == 0) <= 1


# Mixing (2) ----------------------------------------------------------------------------------------------------------


def plain_targets(sizes):
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    left, open_, out = float(sum(sizes.values())), set(order), {}
    while open_:
        share = {s: left * w[s] / sum(w[x] for x in open_) for s in open_}
        over = [s for s in open_ if share[s] > 3 * sizes[s]]
        if not over:
            return out | share
        for s in over:
            out[s] = 3.0 * sizes[s]
            left -= out[s]
            open_.discard(s)
    return out


def test_mix_meets_targets(spark):
    docs = odd_docs(spark, [(r["doc_id"], r["text"], "en", r["source"]) for r in small(spark).collect()])
    rows = mixing.mix(docs, spark.createDataFrame([(1, 2.0), (1, 3.0), (2, 0.5)], "doc_id bigint, weight double")).collect()
    assert len(rows) == docs.count() and all(0 <= r["taken"] <= 3 * r["size"] for r in rows)
    size, taken, source = Counter(), Counter(), {}
    sizes = Counter()
    for r in docs.select("doc_id", "source", "text").collect():
        sizes[r["source"]] += len((r["text"] or "").encode().split())
    want = plain_targets(sizes)
    by_target = Counter()
    for r in rows:
        taken[r["target"]] += r["taken"]
        by_target[r["target"]] = r["source_size"]
    assert sorted(round(t, 6) for t in taken) == sorted({round(t, 6) for t in want.values()})
    for t, n in taken.items():
        assert abs(n - t * sum(abs(v - t) < 1e-6 for v in want.values())) <= sum(abs(v - t) < 1e-6 for v in want.values())
    again = mixing.mix(docs, None).collect()
    assert Counter(map(tuple, again)) == Counter(map(tuple, mixing.mix(docs.repartition(7), None).collect()))
    assert mixing.mix(docs.limit(0)).count() == 0


def test_better_documents_come_first(spark):
    docs = spark.createDataFrame([(i, "one two three", "s" if i < 4000 else "t") for i in range(6000)], "doc_id bigint, text string, source string")
    quality = spark.createDataFrame([(i, 4.0 if i % 2 else 1.0) for i in range(6000)], "doc_id bigint, weight double")
    got = mixing.mix(docs, quality).where("source_size = 6000")  # t is cut: a fifth of its weight is missing
    mean = got.groupBy(F.col("doc_id") % 2).agg(F.avg("taken")).orderBy(F.col("(doc_id % 2)")).collect()
    assert mean[1][1] >= mean[0][1]


# GIF (3) -------------------------------------------------------------------------------------------------------------


def test_lzw_round_trips_at_every_depth():
    r = random.Random(2)
    for depth in range(2, 9):
        for n in (1, 5, 4000, 60_000):
            data = bytes(r.randrange(1 << depth) for _ in range(n))
            assert gif.unpack_codes(gif.pack_codes(data, depth), depth, n) == data
    assert gif.unpack_codes(gif.pack_codes(b""), 8, 0) == b""


def test_lzw_without_clears_when_full():
    """Encoders may keep a full table; widths then stay at twelve bits."""
    data = bytes(random.Random(8).randrange(256) for _ in range(9000))
    bits, width, table, nxt, cur = [], 9, {bytes([i]): i for i in range(256)}, 258, b""
    put = lambda c: bits.extend((c >> i) & 1 for i in range(width))
    put(256)
    for b in data:
        if cur + bytes([b]) in table:
            cur += bytes([b])
            continue
        put(table[cur])
        if nxt < 4096:
            table[cur + bytes([b])] = nxt
            if nxt == 1 << width and width < 12:
                width += 1
            nxt += 1
        cur = bytes([b])
    put(table[cur])
    put(257)
    stream = np.packbits(np.array(bits, np.uint8), bitorder="little").tobytes()
    assert gif.unpack_codes(stream, 8, len(data)) == data


PALETTE = bytes([255, 0, 0, 0, 255, 0, 0, 0, 255, 255, 255, 255])


def test_frames_follow_disposal_transparency_and_interlace():
    base = np.zeros((9, 6), np.uint8)
    patch = np.array([[1, 3], [3, 1]], np.uint8)
    own = bytes([9, 9, 9, 200, 200, 200])
    g = gif.Gif(6, 9, PALETTE, [
        gif.Picture(base, 5, disposal=1, depth=2),
        gif.Picture(patch, 7, 1, 1, transparent=3, disposal=2, depth=2),
        gif.Picture(patch, 1, 3, 3, disposal=3, depth=2),
        gif.Picture((np.arange(54).reshape(9, 6) % 2).astype(np.uint8), 2, palette=own, transparent=1, interlaced=True, depth=2),
    ], loops=0)
    raw = gif.write(g)
    shown = list(gif.compose(gif.parse(raw)))
    assert [d for _, d in shown] == [50, 70, 10, 20] and gif.parse(raw).loops == 0
    red, green = [255, 0, 0, 255], [0, 255, 0, 255]
    assert shown[1][0][1, 1].tolist() == green and shown[1][0][1, 2].tolist() == red  # transparent keeps what was there
    assert shown[2][0][1, 1].tolist() == [0, 0, 0, 0]  # disposal 2 cleared the patch
    assert shown[2][0][3, 3].tolist() == green and shown[3][0][3, 3].tolist() == red  # disposal 3 restored
    assert shown[3][0][0, 0].tolist() == [9, 9, 9, 255] and shown[3][0][0, 1].tolist() == red
    assert gif.histogram(shown[0][0]).sum() == 54 and gif.histogram(shown[2][0]).sum() == 54 - 4 + 0


def test_frame_rows_and_broken_files(spark):
    raw = gif.write(gif.Gif(3, 2, PALETTE, [gif.Picture(np.ones((2, 3), np.uint8), 4, depth=2), gif.Picture(np.zeros((2, 3), np.uint8), 6, depth=2)]))
    media = spark.createDataFrame([(1, raw, "x"), (2, raw[:-4], "x"), (3, None, "x"), (4, b"", "x"), (5, b"GIF89a nonsense", "x"), (1, raw, "x")], "media_id bigint, gif binary, frame string")
    rows = gif.frames(media).collect()
    good = [r for r in rows if r["media_id"] == 1]
    assert sorted((r["frame"], r["start_ms"], r["delay_ms"]) for r in good) == [(0, 0, 40), (0, 0, 40), (1, 40, 60), (1, 40, 60)]
    assert sum(good[0]["colours"]) == 6 and len(good[0]["rgba"]) == 24
    assert all(r["frame"] is None and r["error"] for r in rows if r["media_id"] > 1) and len(rows) == 8
    assert gif.frames(media.limit(0)).count() == 0


def test_payloads_come_back_whole(spark):
    docs = odd_docs(spark, [(i, "é" * i * 70, "fr", "s") for i in range(6)])
    rows = gif.round_trip(docs).collect()
    texts = Counter((t[0], t[1] or "") for t in docs.select("doc_id", "text").collect())
    got = Counter()
    for r in rows:
        assert r["payload_bytes"] % 192 == 0 and r["payload_bytes"] >= max(192, r["n_bytes"])
        match = [t for i, t in texts if i == r["doc_id"] and hashlib.sha256((p := t.encode().ljust(r["payload_bytes"]))).hexdigest() == r["payload_sha256"]]
        assert match and r["n_bytes"] == len(match[0].encode())
        assert r["tail_crc32"] == zlib.crc32(match[0].encode().ljust(r["payload_bytes"])[-16:])
        got[r["doc_id"], match[0]] += 1
    assert got == texts
    assert max(r["frames"] for r in rows) > 1


# Preferences (4) -----------------------------------------------------------------------------------------------------


def test_preference_pairs(spark):
    turn = "array<struct<role:string,text:string>>"
    a, b, c = ("user", "hi"), ("assistant", "yes"), ("assistant", "no <|end|>")
    pairs = spark.createDataFrame([(1, [a, b], [a, c]), (2, [a], [a]), (3, [a, b], [a]), (4, [], [a]), (None, [b], [c])], f"pair_id bigint, chosen {turn}, rejected {turn}")
    got = {r["pair_id"]: r for r in preferences.format_pairs(pairs).collect()}
    assert got[1]["prompt"] == "<|user|>\nhi<|end|>\n" and got[1]["prompt_turns"] == 1 and got[1]["usable"]
    assert got[1]["chosen"] == "<|assistant|>\nyes<|end|>\n" and got[1]["chosen_mask"] == f"assistant:{len(got[1]['chosen'])}:1"
    assert got[1]["rejected"] == "<|assistant|>\nno <\\|end|><|end|>\n"
    assert not got[2]["usable"] and got[2]["chosen"] == got[2]["rejected"] == "" and got[2]["prompt_turns"] == 1
    assert not got[3]["usable"] and got[3]["rejected"] == "" and got[4]["prompt"] == "" and got[None]["usable"]
    assert preferences.format_pairs(pairs.limit(0)).count() == 0


def test_turn_arrays_with_nulls_and_repeats(spark):
    rows = [(1, 1, "assistant", "b"), (1, 0, None, "a"), (1, 1, "assistant", "b"), (None, 0, "user", None), (2, None, "user", "x")]
    got = {r["conv_id"]: [tuple(t) for t in r["turns"]] for r in preferences.turn_arrays(spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")).collect()}
    assert got == {1: [("unknown", "a"), ("assistant", "b"), ("assistant", "b")], None: [("user", "")], 2: [("user", "x")]}


# SentencePiece (5) ---------------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def model():
    return open(queries.tokenizer_path(), "rb").read()


def test_encoding_equals_the_library(model, spark):
    import sentencepiece

    lib, own = sentencepiece.SentencePieceProcessor(model_proto=model), pieces.PrefixEncoder(model)
    r = random.Random(6)
    vocabulary = list(own.rank)
    texts = ["", " ", "  a", "▁x ▁", "Hello  world\n\t x ", "</s><unk><0x0A>", "日本語😀é́", "a\x00b", "�", "x" * 3000, " " * 300, "ab" * 4000]
    texts += ["".join(r.choice(vocabulary) for _ in range(r.randint(1, 9))).replace("▁", r.choice([" ", "▁"])) for _ in range(3000)]
    texts += ["".join(r.choice("abcdeé .▁\n1") for _ in range(r.randint(1, 60))) for _ in range(3000)]
    texts += [x["text"] for x in small(spark).collect()]
    for t in texts:
        ids = own.encode(t)
        want = lib.encode(t, add_eos=True)
        assert ids == want and own.decode(ids) == lib.decode(want), t[:80]


def test_encoded_documents(spark, model):
    docs = odd_docs(spark, [(i, "Some words, here" * i, "en", "s") for i in range(4)])
    got = pieces.encode_documents(docs, model).collect()
    assert len(got) == docs.count()
    own = pieces.PrefixEncoder(model)
    want = Counter((i, len(own.encode(t or "")), hashlib.sha256((t or "").encode()).hexdigest()) for i, t in docs.select("doc_id", "text").collect())
    assert Counter((r["doc_id"], r["n_tokens"], r["decoded_sha256"]) for r in got) == want
    assert all(hashlib.sha256(" ".join(map(str, r["ids"])).encode()).hexdigest() == r["ids_sha256"] and r["ids"][-1] == own.eos for r in got)
    assert pieces.encode_documents(docs.limit(0), model).count() == 0


# URLs (7) ------------------------------------------------------------------------------------------------------------


def test_automaton_equals_globs():
    import re

    r = random.Random(3)
    patterns = ["".join(r.choice("ab*?.") for _ in range(r.randint(1, 9))) for _ in range(40)]
    lines = ["".join(r.choice("ab.") for _ in range(r.randint(0, 14))) for _ in range(500)]
    got = urls.WildcardAutomaton(patterns)
    assert got.words > 1
    fits = got.matches([x.encode() for x in lines])
    for j, p in enumerate(patterns):
        rule = re.compile("".join(".*" if c == "*" else "." if c == "?" else re.escape(c) for c in p))
        assert fits[:, j].tolist() == [rule.fullmatch(x) is not None for x in lines]


def test_url_verdicts(spark):
    cases = {
        "http://a.COM/x": ("a.com", "/x", "com/", "allow"),
        "http://example.com/en/1?q#f": ("example.com", "/en/1", "example.com/en/", "block"),
        "https://www.example.com/en/": ("www.example.com", "/en/", "www.example.com/en/", "allow"),
        "https://m.www.example.com/en/?": ("m.www.example.com", "/en/", "www.example.com/en/", "allow"),
        "http://notexample.com/en/": ("notexample.com", "/en/", "com/", "allow"),
        "http://x.net/es/9": ("x.net", "/es/9", "net/es/", "block"),
        "http://x.net/de/": ("x.net", "/de/", None, "allow"),
        "http://com?x": ("com", "", None, "allow"),
        "http://x.org/ads/1": ("x.org", "/ads/1", None, "block"),
        "no scheme": ("", "", None, "allow"),
        "http://É.net/fr/" + "x" * 5000: ("É.net", "/fr/" + "x" * 5000, "net/fr/", "block"),
        None: ("", "", None, "allow"),
        "": ("", "", None, "allow"),
    }
    pages = spark.createDataFrame([(i, u, "x", "y") for i, u in enumerate(cases)] + [(None, "http://a.com/x", "x", "y")] * 2, "page_id bigint, url string, host string, rule string")
    got = {r["page_id"]: tuple(r)[1:] for r in urls.judge(pages).collect()}
    assert [got[i] for i in range(len(cases))] == list(cases.values())
    assert urls.judge(pages).count() == pages.count() and urls.judge(pages.limit(0)).count() == 0


# Language model (8) --------------------------------------------------------------------------------------------------


def plain_scores(texts, order=3, least=2):
    words = [(t or "").encode().lower().split() for t in texts]
    counts = Counter(tuple(w[i : i + n]) for w in words for n in range(1, order + 1) for i in range(len(w) - n + 1))
    total, out = sum(map(len, words)), []
    for w in words:
        score = 0
        for i in range(len(w)):
            longest = min(order, i + 1)
            n = next((n for n in range(longest, 1, -1) if counts[tuple(w[i - n + 1 : i + 1])] >= least), 1)
            g = tuple(w[i - n + 1 : i + 1])
            score += round((math.log(counts[g] / (counts[g[:-1]] if n > 1 else total)) + (longest - n) * math.log(0.4)) * 1e6)
        out.append((len(w), score))
    return out


@pytest.mark.parametrize("order,block,parts", [(3, 700, 5), (1, 700, 3), (4, 10**6, 2)])
def test_backoff_scores(spark, order, block, parts):
    docs = odd_docs(spark, [(r["doc_id"], r["text"], "en", "s") for r in small(spark).limit(60).collect()] + [(800 + i, "the same words in many texts", "en", "s") for i in range(9)])
    rows = docs.select("doc_id", "text").collect()
    want = Counter((r["doc_id"], *s) for r, s in zip(rows, plain_scores([r["text"] for r in rows], order)))
    got = backoff.score(docs, order=order, block_words=block, parts=parts).collect()
    assert Counter(map(tuple, got)) == want
    if order == 3:
        assert backoff.score(docs.limit(0)).count() == 0


# Embeddings (1) ------------------------------------------------------------------------------------------------------


def brute_links(rows, least=0.98):
    ok = [i for i, (v, lab, e) in enumerate(rows) if v is not None and lab is not None and e is not None and all(x is not None and math.isfinite(x) for x in e) and any(e)]
    a, b, n = [], [], Counter()
    for i in ok:
        for j in ok:
            if i != j and rows[i][1] == rows[j][1] and len(rows[i][2]) == len(rows[j][2]):
                x, y = np.array(rows[i][2], float), np.array(rows[j][2], float)
                if x @ y / (math.sqrt(x @ x) * math.sqrt(y @ y)) >= least:
                    a.append(i)
                    b.append(j)
                    n[i] += 1
    root = roots_of(np.array(a, int), np.array(b, int), len(rows))
    out = []
    for i, (v, _, _) in enumerate(rows):
        least_id = min((rows[j][0] for j in range(len(rows)) if root[j] == root[i] and rows[j][0] is not None), default=None)
        out.append((v, n[i], least_id, None if v is None else v == least_id))
    return out


def test_vector_links_equal_brute_force(spark):
    r = np.random.default_rng(9)
    rows = []
    for c in range(12):
        centre = r.normal(size=16)
        rows += [(16 * c + k, int(c % 3), np.float32(centre + r.normal(size=16) * 0.12).tolist()) for k in range(15)]
        rows.append((16 * c + 15, int(c % 3), rows[-1][2]))
    rows += [(3, 0, rows[40][2]), (3, 1, rows[70][2])]  # an id that stands twice
    nan, inf = float("nan"), float("inf")
    rows += [(500, None, rows[0][2]), (501, 0, None), (502, 0, [0.0] * 16), (503, 0, [nan] + [1.0] * 15), (504, 0, [inf] * 16), (505, 0, [None] + [1.0] * 15), (None, 0, rows[0][2]), (506, 0, [1.0, 2.0]), (507, 0, [2.0, 4.0]), (508, 0, [])]
    df = spark.createDataFrame([(*x, "c", 1) for x in rows], "vec_id bigint, label int, embedding array<float>, links string, rep int")
    for shard in (4096, 20):
        got = smallworld.near_duplicates(df, shard=shard).collect()
        assert Counter(map(tuple, got)) == Counter(brute_links(rows))
    assert smallworld.near_duplicates(df.limit(0)).count() == 0


def test_graph_alone_recalls_most_links():
    r = np.random.default_rng(2)
    centres = r.normal(size=(150, 32))
    raw = np.repeat(centres, 8, axis=0) + r.normal(size=(1200, 32)) * 0.1
    norms = np.linalg.norm(raw, axis=1)
    world = smallworld.SmallWorld(raw / norms[:, None])
    assert world._reached().all() and len(world.layers) > 1
    ids, _ = world.beams(raw / norms[:, None], 32)
    true = (raw @ raw.T) / (norms * norms[:, None]) >= 0.98
    found = np.zeros_like(true)
    i, j = np.nonzero(ids >= 0)
    found[i, ids[i, j]] = True
    assert (found & true).sum() >= 0.95 * true.sum()


def shards_of(raw, parts):
    out = []
    for k in range(parts):
        own = np.arange(k, len(raw), parts)
        v = raw[own].astype(np.float64)
        world = smallworld.SmallWorld(v / np.linalg.norm(v, axis=1)[:, None])
        out.append(smallworld.Shard(raw[own], own, np.ones(len(own), int), world).opened())
    return out


def test_sampled_audits_reach_recall_and_full_audits_are_exact():
    """4,000 vectors in groups of 1 to 700 over two shards; every two shards meet once and credit both ends."""
    r = np.random.default_rng(6)
    sizes = [700, 300, 40, *([5] * 200), *([1] * 1960)]
    raw = np.concatenate([r.normal(size=24) + r.normal(size=(n, 24)) * 0.09 for n in sizes]).astype(np.float32)
    raw = raw[r.permutation(len(raw))]
    unit = raw.astype(np.float64) / np.linalg.norm(raw.astype(np.float64), axis=1)[:, None]
    true = (unit @ unit.T >= 0.98).sum(axis=1) - 1
    shards = shards_of(raw, 2)
    for audit, least in ((smallworld.AUDIT_SHARE, 0.99), (1.0, 1.0)):
        links, a, b = np.zeros(len(raw), np.int64), [], []
        for i, left in enumerate(shards):
            for right in shards[i:]:
                nodes, found, root = left.met(right, 0.98, audit)
                np.add.at(links, nodes, found)
                a.append(nodes)
                b.append(nodes[root])
        assert links.sum() >= least * true.sum() and (links <= true).all()
        if audit == 1.0:
            assert (links == true).all()
        root = roots_of(np.concatenate(a), np.concatenate(b), len(raw))
        i, j = np.nonzero(np.triu(unit @ unit.T >= 0.98, 1))
        want = roots_of(i, j, len(raw))
        assert (root == want).mean() >= least


def test_only_some_queries_are_counted_exactly():
    r = np.random.default_rng(8)
    shard = shards_of(r.normal(size=(3000, 8)).astype(np.float32), 1)[0]
    seen = []
    whole = shard.scan
    shard.scan = lambda queries, which, least: (seen.append(len(which)), whole(queries, which, least))[1]
    list(shard.found(shard, 0.999))
    assert seen[0] == smallworld.AUDIT_ROWS and sum(seen[1:]) < 300


# Registered queries --------------------------------------------------------------------------------------------------


def test_one_query_per_operator():
    import __spark_entry__ as e

    names = e.queries()
    assert all(sum(n.startswith(f"op{i}_") for n in names) == 1 for i in range(1, 11)) and "pipeline" in names
