"""The ten operators against plain versions, held-out labels, and odd inputs."""

import binascii
import hashlib
import math
import random
from collections import Counter

import numpy as np
import pandas as pd
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from kvgraph import store
from kvgraph.llm import ann, chat, exactdup, langid, mixing, neardup, pieces, quality, queries, sharding, warc

BIG = "/root/testdata/sf0.01"
DOCS = "doc_id long, text string, source string, lang string, tid long, node long, label string"


def odd_documents(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, and columns with names used inside."""
    long = " ".join(f"word{i % 977}" for i in range(60_000))
    rows = [(1, None, None, None), (2, "", "a", "en"), (3, "A b C d e f", "a", "en"), (4, "a B c D e f", "b", None), (4, "a B c D e f", "b", None), (5, long, "b", "de"), (6, " \n\t ", "c", "de"), (7, "%%% 123", None, "fr"), (None, "a text without an id here", "a", "en"), (8, "É é a b c d", "a", "fr"), (9, "▁ odd  marks ▁▁", "a", "en"), (10, long.upper(), "a", "de")]
    return spark.createDataFrame([(*r, 0, 0, "x") for r in rows], DOCS)


def documents(spark, d=BIG):
    return spark.read.parquet(f"{d}/documents.parquet")


def as_dict(df, key):
    return {r[key]: r for r in df.collect()}


# 1 mixing
def test_mixing_meets_targets(spark):
    rows = mixing.mix(documents(spark)).collect()
    by = {}
    for r in rows:
        assert 0 <= r.taken <= 3 * r.size and r.taken % max(1, r.size) == 0
        t = by.setdefault(r.source, [0, r.target, 0, 0])
        t[0] += r.taken
        t[2] = max(t[2], r.size)
        t[3] += r.size
    assert abs(sum(t[1] for t in by.values()) - sum(t[3] for t in by.values())) < 1e-3
    for taken, target, largest, _ in by.values():
        assert abs(taken - target) <= 2 * largest
    assert rows and sorted(rows) == sorted(mixing.mix(documents(spark)).collect())


def test_mixing_odd_rows(spark):
    out = mixing.mix(odd_documents(spark))
    rows = out.collect()
    assert len(rows) == 12 and all(r.taken == 0 for r in rows if r.size == 0)
    assert out.where("source is null").select("source_size").distinct().count() == 1
    assert mixing.mix(odd_documents(spark).limit(0)).count() == 0


def test_mixing_cap_and_reshare(spark):
    docs = spark.createDataFrame([(1, "w " * 2, "a"), (2, "w " * 100, "b"), (3, "w " * 100, "c")], "doc_id long, text string, source string")
    t = {r.source: r.target for r in mixing.mix(docs, weights=(5, 1, 1)).collect()}
    assert t["a"] == 6 and t["b"] == t["c"] == 98


def test_apply_mix_repeats_documents(spark):
    docs = documents(spark)
    plan = mixing.mix(docs)
    out = mixing.apply_mix(docs, plan)
    assert out.columns == docs.columns
    assert out.count() == plan.agg(F.sum("copies")).first()[0]


# 2 near duplicates
def shingle_sets(rows):
    out = {}
    for i, text in rows:
        w = (text or "").lower().split()
        out[i] = frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else None
    return out


def plain_classes(sets):
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    index = {}
    for i, s in sets.items():
        for g in s or ():
            index.setdefault(g, []).append(i)
    pairs = Counter()
    for i, s in sets.items():
        near = Counter(j for g in s or () for j in index[g] if j < i)
        for j, common in near.items():
            if common >= 0.8 * (len(s) + len(sets[j]) - common):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
                pairs[i, j] += 1
    return {i: find(i) for i in sets}


def test_near_groups_equal_brute_force(spark):
    docs = documents(spark)
    want = plain_classes(shingle_sets([(r.doc_id, r.text) for r in docs.collect()]))
    got = {r.doc_id: r.class_id for r in neardup.near_groups(docs).collect()}
    assert got == want and len(set(got.values())) < len(got)


def test_near_group_of_many_copies(spark):
    rng = random.Random(1)
    base = [f"w{i}" for i in range(300)]
    rows = []
    for i in range(400):
        w = list(base)
        for k in rng.sample(range(300), 4):
            w[k] = f"x{rng.random()}"
        rows.append((i, " ".join(w)))
    rows += [(1000 + i, " ".join(f"u{i}-{k}" for k in range(100))) for i in range(50)]
    got = {r.doc_id: r.class_id for r in neardup.near_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == plain_classes(shingle_sets(rows))


def test_near_odd_rows(spark):
    rows = neardup.near_groups(odd_documents(spark)).collect()
    got = {r.doc_id: r for r in rows}
    assert len(rows) == 12 and got[4].class_id == 3 and got[10].class_id == 5 and got[1].kept and got[6].kept and got[None].kept
    assert neardup.near_groups(odd_documents(spark).limit(0)).count() == 0
    assert neardup.near_dedup(odd_documents(spark)).columns == odd_documents(spark).columns


def weighted_sets(rows, weight):
    """Shingle -> weight by its count, by the plain definition."""
    out = {}
    for i, text in rows:
        w = (text or "").lower().split()
        counts = Counter(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else Counter()
        out[i] = {g: {"set": 1.0, "count": float(n), "log": 1 + math.log(n)}[weight] for g, n in counts.items()}
    return out


@pytest.mark.parametrize("weight", ["count", "log"])
def test_near_groups_are_those_of_the_weighted_similarity(spark, weight):
    """Texts that differ in how often they say their passages: sets are equal or alike, weights are not."""
    rng = random.Random(3)
    passages = [" ".join(f"p{a}w{i}" for i in range(12)) for a in range(6)]
    rows = [(n, " ".join(p + f" end{j} of it here now" for j, p in enumerate(passages) for _ in range(rng.choice([1, 1, 2, 3, 9])))) for n in range(60)]
    w, parent = weighted_sets(rows, weight), {n: n for n, _ in rows}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in w:
        for b in range(a):
            low = sum(min(x, w[b].get(g, 0)) for g, x in w[a].items())
            if low >= 0.8 * (sum(w[a].values()) + sum(w[b].values()) - low) - 1e-9:
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    got = {r.doc_id: r.class_id for r in neardup.near_groups(spark.createDataFrame(rows, "doc_id long, text string"), weight=weight).collect()}
    assert got == {n: find(n) for n in parent} and 1 < len(set(got.values())) < 60


def test_signatures_of_any_weights_estimate_similarity():
    """Elements with real weights, different in both documents."""
    rng = np.random.default_rng(1)
    elements = rng.integers(0, 1 << 60, 200).astype(np.uint64)
    x, y = rng.gamma(1.0, 2.0, 200) + 0.01, rng.gamma(1.0, 2.0, 200) + 0.01
    true = np.minimum(x, y).sum() / np.maximum(x, y).sum()
    (ca, wa), (cb, wb) = neardup.regions(elements, x), neardup.regions(elements, y)
    assert abs(wa.sum() - x.sum()) < 1e-9
    same = (neardup.signature(ca, 3000, wa) == neardup.signature(cb, 3000, wb)).mean()
    assert abs(same - true) < 0.04 and abs(true - 0.5) < 0.2


def test_planted_near_copies_are_found(spark):
    """Copies with words changed here and there: all that reach the similarity are with their original."""
    rng = random.Random(5)
    rows, near = [], 0
    for n in range(150):
        words = [f"w{rng.randrange(5000)}" for _ in range(rng.randrange(60, 400))]
        copy = [f"x{rng.random()}" if rng.random() < 0.02 else x for x in words]
        rows += [(2 * n, " ".join(words)), (2 * n + 1, " ".join(copy))]
    sets = shingle_sets(rows)
    got = {r.doc_id: r.class_id for r in neardup.near_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for n in range(0, 300, 2):
        a, b = sets[n], sets[n + 1]
        if len(a & b) >= 0.8 * len(a | b):
            near += 1
            assert got[n] == got[n + 1] == n
    assert near > 60


@pytest.mark.parametrize("weight", ["set", "count"])
def test_signatures_estimate_similarity(weight):
    rng = np.random.default_rng(0)
    a = rng.integers(0, 300, 400).astype(np.uint64)
    b = np.concatenate([a[:300], rng.integers(1000, 1400, 100).astype(np.uint64)])
    ca, cb = neardup.cells(a, weight), neardup.cells(b, weight)
    true = len(np.intersect1d(ca, cb)) / len(np.union1d(ca, cb))
    sa, sb = neardup.signature(ca, 2000), neardup.signature(cb, 2000)
    assert abs((sa == sb).mean() - true) < 0.05


def test_signatures_stay_and_heights_are_drawn_for_near_darts_only(monkeypatch):
    """The digest is of the signatures before darts beyond the limit were left without a height."""
    drawn, real = [], neardup.height
    monkeypatch.setattr(neardup, "height", lambda h: drawn.append(h.size) or real(h))
    out = hashlib.sha256()
    for n in (1, 2, 40, 3000):
        c = neardup.cells(np.arange(n, dtype=np.uint64) * np.uint64(977) // np.uint64(1500), "log")
        out.update(c.tobytes() + neardup.signature(c, 125, neardup.weights(c, "log")).tobytes() + neardup.signature(c, 125).tobytes())
    assert out.hexdigest()[:16] == "b1e49854d86a7ff9"
    assert sum(drawn) < 1.5 * 8 * (125 * math.log(125) + 250)


# 3 chat
texts = st.lists(st.sampled_from([*"ab\\[]/<>sSYINTROLEX \n", "[INST]", "</s>", "é"]), max_size=40).map("".join)


@settings(max_examples=300, deadline=None)
@given(st.lists(st.tuples(st.sampled_from(["user", "assistant", "system", "", "tool", "[ROLE]\\"]), texts), max_size=6))
def test_format_reads_back(turns):
    f = chat.Formatter()
    segs = f.segments(turns)
    whole = "".join(s for s, _ in segs)
    assert [(r, t) for r, t, _, _ in f.parse(whole)] == turns
    assert [f.unescape(s) for s, loss in segs if loss] == [t for r, t in turns if r == "assistant"]


def test_machine():
    f = chat.Formatter()
    assert f.validate(["system", "user", "assistant"]) is None
    assert "after user" in f.validate(["user", "user"]) and f.validate(["user"]).startswith("ends") and f.validate([]) and f.validate(["assistant"])


def test_chat_odd_rows(spark):
    rows = spark.createDataFrame([(1, 0, None, None), (1, None, "user", "x"), (None, 0, "user", "y"), (1, 0, None, None), (2, 0, "assistant", "z" * 100_000)], "conv_id long, turn long, role string, text string")
    got = as_dict(chat.read_back(chat.format_conversations(rows)), "conv_id")
    assert got[1].n_turns == 3 and got[2].loss_chars == 100_000 and got[None].n_turns == 1 and not got[1].valid
    assert got[1].turns_sha256 == hashlib.sha256(b"user\nx\n\n\n\n\n").hexdigest()
    assert chat.format_conversations(rows.limit(0)).count() == 0


# 4 sharding
def test_sharding_laws(spark):
    docs = documents(spark)
    rows = sharding.shard_rows(docs, 8).collect()
    n = Counter(r.shard for r in rows)
    assert len(rows) == docs.count() and max(n.values()) - min(n.values()) <= 1 and len(n) == 8
    for s in n:
        assert sorted(r.slot for r in rows if r.shard == s) == list(range(n[s]))
    assert sorted(rows) == sorted(sharding.shard_rows(docs, 8).collect())


def test_sharding_reruns_agree_on_a_large_table(spark):
    """Whatever partitions the rows lie in; sizes and checksums by plain Python."""
    docs = documents(spark, "/root/testdata/sf0.1")
    first = sorted(sharding.shard_rows(docs, 8).collect())
    assert first == sorted(sharding.shard_rows(docs.repartition(23, "source"), 8).collect())
    want = sorted((r.doc_id, len((r.text or "").encode()) + 1, binascii.crc32((r.text or "").encode())) for r in docs.collect())
    assert sorted((r.doc_id, r["size"], r.text_crc32) for r in first) == want


def test_sharding_of_one_row_many_times(spark):
    rows = sharding.shard_rows(spark.range(30_000).select(F.lit(7).cast("long").alias("doc_id"), F.lit("x").alias("text")), 7).collect()
    n = Counter(r.shard for r in rows)
    assert len(rows) == 30_000 and max(n.values()) - min(n.values()) <= 1
    assert sorted((r.shard, r.slot) for r in rows) == sorted((s, k) for s in n for k in range(n[s]))


def test_matrix_margins_and_distribution():
    rows, shards = [50, 30, 20], [34, 33, 33]
    lines = [sharding.communication_matrix(rows, shards, s) for s in range(3000)]
    for m in lines[:50]:
        assert [sum(x) for x in m] == rows and [sum(x) for x in zip(*m, strict=True)] == shards
    x = np.array([m[0][0] for m in lines])
    want = np.random.default_rng(1).hypergeometric(34, 66, 50, 3000)
    assert abs(x.mean() - 17) < 0.2 and abs(x.std() - want.std()) < 0.2


def test_sharding_odd_rows(spark):
    rows = sharding.shard_rows(odd_documents(spark), 5).collect()
    assert len(rows) == 12 and {r.doc_id: r.size for r in rows}[1] == 1 and {r.doc_id: r.text_crc32 for r in rows}[1] == 0
    assert sharding.shard_rows(odd_documents(spark).limit(0)).count() == 0


def test_shards_hold_the_texts(spark):
    """Each shard's folder has its rows whole, in order of their slots, repeated and null ones among them."""
    docs = odd_documents(spark).unionByName(spark.range(9000).select(F.lit(7).cast("long").alias("doc_id"), F.lit("hot row").alias("text")), allowMissingColumns=True)
    path = store.fresh_path(spark, "shards")
    sharding.write_shards(docs, path, 5)
    rows = sharding.read_shards(spark, path).collect()
    assert Counter((r.doc_id, r.text) for r in rows) == Counter((r.doc_id, r.text) for r in docs.collect())
    placed = {(r.shard, r.slot): (r.doc_id, r.text) for r in rows}
    assert placed == {(r.shard, r.slot): (r.doc_id, r.text) for r in sharding.shard_rows(docs, 5).collect()} and len(placed) == len(rows)
    for s in range(5):
        one = spark.read.parquet(f"{path}/shard={s}")
        assert sorted(r.slot for r in one.collect()) == list(range(one.count()))
        stretches = one.groupBy(F.input_file_name()).agg(F.min("slot").alias("a"), F.max("slot").alias("b"), F.count(F.lit(1)).alias("n")).collect()
        assert all(r.b - r.a + 1 == r.n for r in stretches)
    none = store.fresh_path(spark, "shards")
    sharding.write_shards(docs.limit(0), none, 5)
    assert sharding.read_shards(spark, none).count() == 0


# 5 quality
def test_quality_agrees_with_labels(spark):
    d = "/root/testdata/sf0.1"
    docs = documents(spark, d)
    got = quality.score_documents(docs, quality.fit(docs)).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").toPandas()
    rank = got["score"].rank()
    good = got["quality"] == 1
    auc = (rank[good].sum() - good.sum() * (good.sum() + 1) / 2) / (good.sum() * (~good).sum())
    assert auc > 0.95 and got[good]["kept"].mean() > 0.995 and got[~good]["kept"].mean() < 0.2


def test_labellers_leave_short_and_numbered_texts_alone():
    for text in ("Yes.", "It's here, isn't it?", "Call +1 (555) 010-9999 at 10.", "One line.\nAnother line."):
        assert min(quality.votes(text)) >= 0, text
    for text, labeller in (("@@## $$%% &&** ~~", "noise"), ("BUY NOW!!! BEST OFFER!!!", "shouting"), ("so so so it it it goes goes goes on on on", "repetition")):
        assert quality.votes(text)[quality.LABELLERS.index(labeller)] == -1, text


def test_prior_finds_bad_texts_that_one_labeller_knows():
    """Three kinds of bad text, each seen by one labeller only."""
    patterns = np.array([[2, 2, 2], [0, 2, 2], [2, 0, 2], [2, 2, 0], [0, 0, 2]])
    counts = np.array([900.0, 30, 30, 30, 10])
    good, _, _, _ = quality.expectation_maximisation(patterns, counts, kinds=3)
    assert good[0] > 0.9 and good[1:].max() < 0.1


def test_expectation_maximisation_finds_accuracies():
    rng = np.random.default_rng(0)
    truth = rng.random(20_000) < 0.7
    right = [0.95, 0.9, 0.6, 0.8]
    votes = np.stack([np.where(rng.random(20_000) < 0.2, 1, np.where((rng.random(20_000) < p) == truth, 2, 0)) for p in right], 1)
    patterns, counts = np.unique(votes, axis=0, return_counts=True)
    _, chances, share, _ = quality.expectation_maximisation(patterns, counts.astype(float))
    assert abs(share - 0.7) < 0.02
    for k, p in enumerate(right):
        assert abs(chances[1, k, 2] / (chances[1, k, 2] + chances[1, k, 0]) - p) < 0.03


@pytest.mark.parametrize("n", [2000, 200_000])
def test_estimates_do_not_depend_on_the_size(n):
    """Three labellers that call a tenth of good text and four fifths of bad text bad, whatever the number of texts."""
    rng = np.random.default_rng(0)
    good = rng.random(n) < 0.8
    votes = np.stack([np.where(rng.random(n) < np.where(good, 0.1, 0.8), 0, 2) for _ in range(3)], 1)
    patterns, counts = np.unique(votes, axis=0, return_counts=True)
    _, chances, share = quality.estimate(patterns, counts.astype(float))
    assert abs(share - 0.8) < 0.03 and np.abs(chances[1, :, 0] - 0.1).max() < 0.03 and np.abs(chances[0, :, 0] - 0.8).max() < 0.08


def test_quality_scores_equal_brute_force(spark):
    """Features counted gram by gram, the product summed one by one; posteriors from the pattern table."""
    docs = documents(spark)
    scorer = quality.fit(docs)
    some = docs.orderBy("doc_id").limit(40).collect()
    got = as_dict(quality.score_documents(docs.where(F.col("doc_id") <= some[-1].doc_id), scorer), "doc_id")
    for r in some:
        grams = plain_grams(r.text, scorer.dims)
        length = sum(math.log1p(c) ** 2 for c in grams.values()) ** 0.5 or 1.0
        z = scorer.bias + sum(math.log1p(c) / length * scorer.weights[i] for i, c in grams.items())
        said = [v + 1 for v in quality.votes(r.text)] if r.text and r.text.split() else None
        if said is None:
            assert got[r.doc_id].score == got[r.doc_id].posterior == 0.0
            continue
        z += sum(scorer.weights[scorer.dims + 3 * k + v] for k, v in enumerate(said))
        assert abs(got[r.doc_id].score - 1 / (1 + math.exp(-z))) < 1e-9
        assert got[r.doc_id].posterior == scorer.posterior[sum(v * 3 ** (len(said) - 1 - k) for k, v in enumerate(said))]


def plain_grams(text, dims, longest=3):
    """Counts of hashed character n-grams, gram by gram."""
    codes, out, low = [ord(c) for c in (text or "").lower()], Counter(), (1 << 32) - 1
    for n in range(1, longest + 1):
        for at in range(len(codes) - n + 1):
            h = 0
            for c in codes[at : at + n]:
                h = ((h * 0x01000193) & low) ^ ((c * 0x9E3779B1) & low)
            h = ((h ^ (h >> 15)) * 0x85EBCA6B) & low
            out[h >> (32 - dims.bit_length() + 1)] += 1
    return out


def test_language_scores_equal_brute_force(spark):
    """Frequencies, weights by TF-IDF and the softmax, one by one, over a table of 200 documents."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    train = docs.where(~langid.held_out())
    model = langid.fit(train)
    rows = [r for r in train.collect() if r.lang is not None]
    seen = Counter(i for r in rows for i in plain_grams(r.text, langid.DIMS))
    idf = {i: math.log((1 + len(rows)) / (1 + n)) + 1 for i, n in seen.items()}
    got = as_dict(langid.identify(docs, model), "doc_id")
    assert model.langs == sorted({r.lang for r in rows})
    for r in docs.collect():
        if not any(c.isalpha() for c in r.text or ""):
            assert got[r.doc_id].lang_pred == "und" and got[r.doc_id].score == 0
            continue
        v = {i: math.log1p(c) * idf.get(i, 0.0) for i, c in plain_grams(r.text, langid.DIMS).items()}
        length = sum(x * x for x in v.values()) ** 0.5 or 1.0
        z = [(sum(x / length * model.weights[i, k] for i, x in v.items()) + model.weights[-1, k]) / model.temperature for k in range(len(model.langs))]
        e = [math.exp(x - max(z)) for x in z]
        best = max(range(len(e)), key=lambda k: e[k])
        assert got[r.doc_id].lang_pred == model.langs[best] and abs(got[r.doc_id].score - e[best] / sum(e)) < 1e-9


def test_rare_languages_are_learned_and_signs_are_no_letters(spark):
    rows = [(i, f"the words of a text number {i} are plain and long enough", "en") for i in range(9000)] + [(10_000 + i, f"тихий вечер над рекой номер {i}", "ru") for i in range(12)]
    model = langid.fit(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    assert model.langs == ["en", "ru"] and model.predict("тихая река")[0] == "ru" and model.predict("plain words")[0] == "en"
    for text in ("½ ²", "① Ⅷ 12", "_ - !", "", None):
        assert model.predict(text) == ("und", 0.0)


def test_quality_odd_rows(spark):
    docs = odd_documents(spark)
    rows = quality.score_documents(docs, quality.fit(docs)).collect()
    assert len(rows) == 12 and not next(r for r in rows if r.doc_id == 1).kept and not next(r for r in rows if r.doc_id == 6).kept
    none = docs.limit(0)
    assert quality.score_documents(none, quality.fit(none)).count() == 0


# 6 exact dedup
def test_exact_odd_rows(spark):
    got = exactdup.exact_groups(odd_documents(spark)).collect()
    by = {r.doc_id: r for r in got}
    assert len(got) == 12 and by[1].keep_id == 2 and by[3].keep_id == 4 and by[3].group_size == 3 and by[5].keep_id == 10 and by[None].kept and by[8].kept
    assert by[1].text_sha256 == hashlib.sha256(b"").hexdigest()
    assert exactdup.exact_groups(odd_documents(spark).limit(0)).count() == 0


def test_directory_covers_keys(spark):
    keys = spark.range(20_000).select(F.xxhash64("id").alias("h"))
    d = exactdup.directory(keys, capacity=100).collect()
    deep = d[0].depth
    assert all(r.bucket <= r.slot < r.bucket + 2 ** (deep - r.local_depth) for r in d)
    held = keys.withColumn("slot", F.shiftrightunsigned("h", 64 - deep)).join(spark.createDataFrame(d), "slot").groupBy("bucket").count().agg(F.max("count"), F.sum("count")).first()
    assert held[1] == 20_000 and held[0] <= 100


def test_exact_groups_come_through_the_index(spark):
    """A directory that names the wrong buckets loses rows; owners number chains without another exchange."""
    docs = documents(spark)
    index = exactdup.build_index(docs, capacity=50)
    assert index.found().count() == docs.count()
    slots = index.slots.collect()
    assert len({r.bucket for r in slots}) > 8 and max(r.local_depth for r in slots) <= slots[0].depth
    index.slots = index.slots.withColumn("bucket", F.when(F.col("slot") % 2 == 0, F.lit(-1)).otherwise(F.col("bucket")))
    assert index.found().count() < docs.count()


def test_texts_of_one_key_become_a_chain(spark, monkeypatch):
    """With a hash of eight values nearly all texts collide, and bytes alone tell them apart."""
    real = F.xxhash64
    monkeypatch.setattr(exactdup.F, "xxhash64", lambda *c: F.pmod(real(*c), F.lit(8)) if len(c) == 1 else real(*c))
    rows = [(i, f"text {i % 40}".upper() if i % 2 else f"text {i % 40}") for i in range(200)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    index = exactdup.build_index(docs)
    assert index.entries.agg(F.max("chain")).first()[0] >= 4 and index.entries.count() == 40
    got = {r.doc_id: (r.keep_id, r.group_size) for r in exactdup.exact_groups(docs).collect()}
    assert got == {i: (160 + i % 40, 5) for i in range(200)}


def test_hot_texts_are_folded_before_they_move(spark):
    docs = spark.range(5000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, F.lit("HOT text")).otherwise(F.concat(F.lit("t"), F.col("id") % 500)).alias("text"))
    index = exactdup.build_index(docs)
    assert index.hot.count() == 1
    got = exactdup.exact_groups(docs)
    assert got.where("keep_id = 4998").count() == 1667 == got.where("keep_id = 4998").first().group_size and got.where("kept").count() == 501


# 7 pieces
def test_pieces_equal_library(spark):
    import sentencepiece

    path = queries.piece_model()
    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    for docs in (documents(spark), odd_documents(spark)):
        want = Counter()
        for r in docs.collect():
            ids = sp.encode(r.text or "", add_bos=True, add_eos=True)
            want[r.doc_id, len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(sp.decode(ids).encode()).hexdigest()] += 1
        assert Counter(tuple(r) for r in pieces.encode_documents(docs, path).collect()) == want
    assert pieces.encode_documents(documents(spark).limit(0), path).count() == 0


@settings(max_examples=400, deadline=None)
@given(st.lists(st.sampled_from([*"ab ▁\n\t　é漢😀\u0000", "<s>", "   ", "the"]), max_size=30).map("".join))
def test_chunks_equal_library(text):
    import sentencepiece

    path = queries.piece_model()
    global _table
    if "_table" not in globals():
        _table = pieces.ChunkTable(path), sentencepiece.SentencePieceProcessor(model_file=path)
    assert _table[0].encode(text) == _table[1].encode(text, add_bos=True, add_eos=True)


# 8 WARC
def test_warc_odd_rows_and_lookup(spark):
    rows = [(3, "http://www.A.example.com/x y?q=1#f", "<p>é</p>"), (1, "https://a.example.com:8080/", "<p>é</p>"), (2, None, None), (4, "http://www.a.example.com/x y?q=1", ""), (4, "http://www.a.example.com/x y?q=1", ""), (5, "not a url\r\nX: 1", "z" * 500_000)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = warc.archive_pages(pages).collect()
    by = {r.page_id: r for r in got}
    assert len(got) == 6 and by[3].record_type == "revisit" and by[3].refers_to == 1 and by[4].refers_to == 2 and by[2].record_type == "response" and by[5].payload_bytes == 500_000
    assert by[2].payload_digest == "3I42H3S6NNFQ2MSVX7XZKYAYSCX5QBYJ" and by[3].payload_bytes == 9
    assert warc.archive_pages(pages.limit(0)).count() == 0


def test_warc_lookup_finds_every_url(spark):
    pages = spark.read.parquet(f"{BIG}/pages.parquet")
    from kvgraph.llm.common import fresh_path

    root = fresh_path(spark, "warc")
    parts = warc.write_index(warc.write_archives(pages, root), root, lines=7).orderBy("first_key").collect()
    for r in pages.limit(40).collect():
        found = {x["page_id"]: x for x in warc.lookup(parts, root, r.url)}
        assert found[r.page_id]["url"] == r.url and found[r.page_id]["payload"].decode() == r.html
    assert warc.lookup(parts, root, "http://nowhere.test/") == []
    assert warc.url_key("https://www.Example.com:443/a?b#c") == "com,example,www)/a?b"


# 9 language
def test_language_held_out(spark):
    got = queries.op9_language(spark, BIG).join(documents(spark).select("doc_id", "lang", "text"), "doc_id").where("held_out and lang is not null").toPandas()
    assert len(got) > 150 and (got["lang_pred"] == got["lang"]).mean() > 0.97 and got["score"].between(0, 1).all()


def test_language_odd_rows(spark):
    docs = odd_documents(spark)
    rows = langid.identify(docs, langid.fit(documents(spark))).collect()
    by = {r.doc_id: r for r in rows}
    assert len(rows) == 12 and by[1].lang_pred == by[2].lang_pred == by[6].lang_pred == by[7].lang_pred == "und" and by[5].lang_pred != "und"
    none = docs.limit(0)
    assert {r.lang_pred for r in langid.identify(docs, langid.fit(none)).collect()} == {"und"}
    assert langid.identify(none, langid.fit(none)).count() == 0
    assert langid.keep_recognised(documents(spark)).count() > 980


def test_ftrl_is_sparse_and_calibrated():
    rng = np.random.default_rng(0)
    rows = [(rng.choice(500, 20, replace=False) + 500 * y, np.full(20, 0.2), y) for y in rng.integers(0, 2, 400)]
    w = langid.ftrl(rows, 2000, 2)
    assert (w[1000:-1] == 0).all() and (w != 0).mean() < 0.6
    model = langid.Model(["a", "b"], np.ones(2000), w)
    assert 0.05 <= langid.temperature(model, rows[:50]) <= 5


# 10 neighbours
def brute(rows, every=20, k=20):
    ids = [i for i, _ in rows]
    x = np.array([v for _, v in rows], np.float64)
    out = {}
    for q, v in rows:
        if q % every == 0:
            s = [float(np.dot(v, y)) for y in x]
            out[q] = [i for _, i in sorted((-a, i) for a, i in zip(s, ids, strict=True) if i != q)][:k]
    return out


def test_neighbours_recall_and_check(spark):
    v = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    want = brute([(r.vec_id, np.array(r.embedding, np.float64)) for r in v.collect()])

    def recall(df):
        got = df.groupBy("query_id").agg(F.collect_list("vec_id").alias("l")).collect()
        assert len(got) == len(want)
        return np.mean([len(set(r.l) & set(want[r.query_id])) / 20 for r in got])

    assert recall(ann.nearest(v)) > 0.999
    assert recall(ann.nearest(v, check=False, block=64)) > 0.9


@pytest.mark.parametrize("clusters", [0, 300])
def test_curves_alone_find_nine_in_ten(spark, clusters):
    """Vectors without structure and in clusters, double components, the windows of the query's own parameters."""
    rng = np.random.default_rng(2)
    x = rng.normal(size=(30_000, 32))
    if clusters:
        x = rng.normal(size=(clusters, 32))[rng.integers(0, clusters, len(x))] + 0.2 * x
    x /= np.linalg.norm(x, axis=1)[:, None]
    v = spark.createDataFrame(pd.DataFrame({"vec_id": np.arange(len(x)), "embedding": x.tolist(), "r": 0}))
    got = {}
    for r in ann.nearest(v, every=300, check=False).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    hits = []
    for q in range(0, len(x), 300):
        s = x @ x[q]
        s[q] = -np.inf
        hits.append(len(got[q] & set(np.argpartition(-s, 20)[:20])) / 20)
    assert len(got) == 100 and np.mean(hits) > 0.9


def test_neighbours_odd_rows(spark):
    inf, nan = float("inf"), float("nan")
    rows = [(0, [1.0, 0.0]), (20, None), (40, []), (60, [0.0, 0.0]), (1, [1.0, None]), (2, [nan, 1.0]), (3, [inf, 1.0]), (4, [1.0, 2.0, 3.0]), (5, [0.5, 0.5]), (None, [1.0, 1.0])]
    rows += [(100 + i, [3.0, 4.0]) for i in range(60)]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = {}
    for r in sorted(ann.nearest(v).collect()):
        got.setdefault(r.query_id, []).append(r.vec_id)
    assert set(got) == {0, 100, 120, 140}
    assert got[0] == list(range(100, 120)) and got[120] == list(range(100, 120)) and got[100] == list(range(101, 121))
    assert ann.nearest(v.limit(0)).count() == 0


@pytest.mark.parametrize("width,scale", [(40, 1.0), (48, 0.1)])
def test_neighbours_ties_go_to_smaller_ids(spark, width, scale):
    """Distinct vectors with two components set: scores take three values, so hundreds tie at every cut."""
    pairs = [(i, j) for i in range(width) for j in range(i)]
    ids = random.Random(0).sample(range(10 * len(pairs)), len(pairs))
    rows = [(n, [scale * (x in p) for x in range(width)]) for n, p in zip(ids, pairs, strict=True)]
    x = np.array([v for _, v in rows], np.float32).astype(np.float64)
    want = brute(list(zip(ids, x, strict=True)))
    got = {}
    for r in sorted(ann.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect()):
        got.setdefault(r.query_id, []).append(r.vec_id)
    assert got == want


def test_met_keeps_smallest_of_equal_scores():
    import pyarrow as pa

    nodes = np.random.default_rng(0).permutation(512)
    t = pa.table({"role": [0] * 512 + [1], "node": [*nodes, 600], "emb": [[float(i == j) for j in range(512)] + [0.0] for i in range(512)] + [[0.0] * 512 + [1.0]], "floor": [-np.inf] * 513})
    assert sorted(ann.met(21)(t).column("c").to_pylist()) == list(range(21))


def test_hilbert_is_a_walk():
    grid = np.array([(a, b, c) for a in range(8) for b in range(8) for c in range(8)])
    key = ann.hilbert(grid, 3)
    walk = grid[np.argsort(key)]
    assert sorted(key) == list(range(512)) and (np.abs(np.diff(walk, axis=0)).sum(1) == 1).all()


# pipeline
def test_pipeline_stages(spark):
    import corpus_pipeline as p

    docs = documents(spark)
    for name, step in p.STAGES[:-1]:
        before = docs
        docs = step(spark, docs, BIG)
        assert docs.columns == before.columns
        docs = __import__("kvgraph.llm.common", fromlist=["stage"]).stage(docs, name)
        if name == "near":
            texts = [r.text for r in docs.collect()]
            assert len(set(plain_classes(shingle_sets(enumerate(texts))).values())) == len(texts)
        if name == "exact":
            assert docs.select(F.lower("text")).distinct().count() == docs.count()
    assert p.run(spark, BIG).count() == docs.count() > 500


def test_pipeline_stages_on_odd_and_empty_tables(spark):
    """Nulls in any column, repeated rows, clashing columns; a table without rows stays one."""
    import corpus_pipeline as p

    docs = odd_documents(spark).union(odd_documents(spark)).withColumn("row", F.lit(1)).withColumn("at", F.lit(2)).withColumn("h", F.lit("x"))
    for name, step in p.STAGES:
        out, none = step(spark, docs, BIG), step(spark, docs.limit(0), BIG)
        assert none.count() == 0 and step.__doc__
        if name != "encoded":
            assert out.columns == none.columns == docs.columns
        else:
            assert out.count() == docs.count()
    near = [r.text for r in p.near(spark, docs, BIG).collect()]
    fold = Counter((t or "").lower() for t in near if t and t.split())
    assert set(fold.values()) == {1}  # one of each, repeated rows and missing ids included


def test_pipeline_stages_on_repeated_and_null_ids(spark):
    import corpus_pipeline as p

    docs = odd_documents(spark)
    more = [(None, "A text without an id here", "a"), (None, None, "b"), (20, "A TEXT with and without an id", "a"), (None, "a text with and without an id", "a")]
    more += [(30, "said once under this id", "a"), (30, "and said otherwise under this one", "a")] + [(31, f"six rows of one id, this is {i}", "c") for i in range(6)] + [(None, "the very same row", "b")] * 5
    docs = docs.union(spark.createDataFrame([(i, t, s, "en", 0, 0, "x") for i, t, s in more], DOCS))
    fold = lambda t: (t or "").translate(str.maketrans(exactdup.string.ascii_uppercase, exactdup.string.ascii_lowercase))
    best = {}
    for r in docs.collect():
        best[fold(r.text)] = max(best.get(fold(r.text), -1), -1 if r.doc_id is None else r.doc_id)
    kept = p.exact(spark, docs, BIG)
    assert kept.columns == docs.columns
    assert sorted((fold(r.text), -1 if r.doc_id is None else r.doc_id) for r in kept.collect()) == sorted(best.items())
    for some in (docs, kept):
        plan = mixing.mix(some)
        planned, got, held = Counter(), Counter(), Counter()
        for r in plan.collect():
            planned[r.doc_id, r.source, r.size] += r.copies
        for r in some.collect():
            held[r.doc_id, r.source, r.text] += 1
        out = mixing.apply_mix(some, plan)
        for r in out.select("*", mixing.word_count().alias("size")).collect():
            got[r.doc_id, r.source, r.size] += 1
        assert out.columns == some.columns and got == +planned
        assert all(n <= 3 * held[k] for k, n in Counter((r.doc_id, r.source, r.text) for r in out.collect()).items())
