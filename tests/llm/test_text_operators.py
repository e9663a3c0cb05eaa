"""Operators on documents against brute force, on odd rows, and on the smallest tables."""

import hashlib
import math
import os
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from repsample.llm import byte_bpe, jaccard_join, ngram_lm, packing, pii, quality_classifier, quality_rules
from repsample.llm.queries import queries
from tests.llm.conftest import TEXTS

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
ENCODER = ("byte_bpe_multi_50k.tiktoken",)


def ranks():
    from repsample import _tokenizer_assets as p

    return p.path(ENCODER[0]), p.PATTERN


def key(row):
    return (row["doc_id"] is None, row["doc_id"] or 0)


# ---- byte-level BPE


def test_bpe_equals_the_library(odd, nothing, spark):
    import tiktoken

    enc = byte_bpe.encoder(*ranks())
    assert isinstance(enc, tiktoken.Encoding)
    for part in (1, 40, 1 << 16):
        for _, t in TEXTS:
            ids = byte_bpe.encode_text(enc, t, part)
            assert ids == enc.encode_ordinary(t or "") and enc.decode_bytes(ids) == (t or "").encode()
    out = {r["doc_id"]: r for r in byte_bpe.round_trip_digests(odd, "doc_id", "text", *ranks()).collect()}
    for i, t in TEXTS:
        ids = enc.encode_ordinary(t or "")
        assert out[i]["n_tokens"] == len(ids)
        assert out[i]["ids_sha256"] == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert out[i]["decoded_sha256"] == hashlib.sha256((t or "").encode()).hexdigest()
    both = byte_bpe.decode(byte_bpe.encode(odd, "doc_id", "text", *ranks()), "doc_id", "ids", *ranks())
    assert {r["doc_id"]: bytes(r["data"]).decode() for r in both.collect()} == {i: t or "" for i, t in TEXTS}
    assert byte_bpe.round_trip_digests(nothing, "doc_id", "text", *ranks()).count() == 0


# ---- quality rules


def rule_counts(t):
    words = WORD.findall(t)
    grams = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    times = Counter(grams)
    covered = {i + k for i, g in enumerate(grams) if times[g] > 1 for k in range(3)}
    lines = [x for x in t.split("\n") if WORD.search(x)]
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(covered)


def test_rule_counts(odd, nothing, documents):
    for df in (odd, documents):
        own = {(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()}
        got = {r["doc_id"]: r for r in quality_rules.judged(df, "doc_id", "text").collect()}
        for i, t in own:
            r = got[i]
            assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == rule_counts(t or ""), i
            assert r["base_failed"] == (r["n_words"] < 50 or 100 * r["n_repeat_words"] > 50 * r["n_words"])
            assert not (r["base_failed"] and r["kept"])
    assert quality_rules.judged(nothing, "doc_id", "text").count() == 0


def test_rules_keep_good_and_reject_bad(spark, small):
    out = quality_rules.judged(spark.read.parquet(f"{small}/documents.parquet"), "doc_id", "text")
    both = out.join(spark.read.parquet(f"{small}/labels.parquet"), "doc_id").where("not base_failed").groupBy("quality", "kept").count().collect()
    n = {(r["quality"], r["kept"]): r["count"] for r in both}
    assert n.get((1, False), 0) == 0 and n.get((0, True), 0) <= 0.1 * n.get((0, False), 1)


@pytest.mark.parametrize("rate", [0.002, 0.01, 0.03, 0.06, 0.10])
def test_estimation_finds_planted_reliabilities(rate):
    rng = np.random.default_rng(1)
    good = rng.random(20_000) < 0.8
    rates = np.array([0.50, 0.55, 0.65, 0.40, 0.58, 0.63, 0.52, 0.70])
    fired = rng.random((20_000, 8)) < np.where(good[:, None], rate, rates)
    votes = np.where(fired, quality_rules.REJECT, quality_rules.KEEP)
    patterns, times = np.unique(votes, axis=0, return_counts=True)
    model = quality_rules.fit(patterns, times.astype(float))
    assert abs(model.good - 0.8) < 0.05 and np.abs(model.reject[:, 0] - rates).max() < 0.08
    assert np.abs(model.reject[:, 1] - rate).max() < 0.02
    assert quality_rules.fit(np.zeros((0, 8), int), np.zeros(0)).good == quality_rules.START_GOOD


def brute_rule_model(votes):
    """Estimation row by row, without patterns or matrices."""
    n, k = len(votes), len(votes[0])
    good, reject = quality_rules.START_GOOD, [list(quality_rules.START_REJECT) for _ in range(k)]

    def posterior(row):
        like = [1 - good, good]
        for r, v in zip(reject, row, strict=True):
            for c in (0, 1):
                like[c] *= r[c] if v == quality_rules.REJECT else 1 - r[c] if v == quality_rules.KEEP else 1
        return like[1] / (like[0] + like[1])

    more = quality_rules.PRIOR * n
    for _ in range(60):
        p = [posterior(row) for row in votes]
        for j in range(k):
            for c in (0, 1):
                share = [x if c else 1 - x for x in p]
                fired = sum(x for x, row in zip(share, votes, strict=True) if row[j] == quality_rules.REJECT)
                voted = sum(x for x, row in zip(share, votes, strict=True) if row[j] != quality_rules.ABSTAIN)
                new = (fired + more * quality_rules.START_REJECT[c]) / (voted + more)
                reject[j] = [*reject[j][:c], min(max(new, 1e-6), 1 - 1e-6), *reject[j][c + 1 :]]
        good = (sum(p) + more * quality_rules.START_GOOD) / (n + more)
    return posterior


def test_verdicts_equal_brute_force(documents):
    out = quality_rules.judged(documents, "doc_id", "text").collect()
    ratio = lambda r, rule: sum(r[k] for k in rule.top) / (max(r[rule.bottom], 1) if rule.bottom else 1)

    def vote(r, rule):
        if rule.bottom and not r[rule.bottom]:
            return quality_rules.ABSTAIN
        x = ratio(r, rule)
        if rule.low:
            return quality_rules.REJECT if x < rule.reject else quality_rules.KEEP if x >= rule.keep else quality_rules.ABSTAIN
        return quality_rules.REJECT if x > rule.reject else quality_rules.KEEP if x <= rule.keep else quality_rules.ABSTAIN

    votes = [[vote(r, rule) for rule in quality_rules.RULES] for r in out]
    posterior = brute_rule_model(votes)
    for r, row in zip(out, votes, strict=True):
        assert r["posterior"] == pytest.approx(posterior(row), abs=1e-6)
        assert r["kept"] == (not r["base_failed"] and posterior(row) >= 0.5)


def test_the_method_is_not_all_must_pass(spark, small):
    out = quality_rules.judged(spark.read.parquet(f"{small}/documents.parquet"), "doc_id", "text").where("not base_failed")
    rejects = lambda codes: (quality_rules.unpack(codes) == quality_rules.REJECT).sum(axis=1)
    rows = out.select("pattern", "kept").toPandas()
    one = rows["kept"][rejects(rows["pattern"].to_numpy()) == 1]
    assert one.any()


# ---- quality classifier


def test_classifier_on_held_out_rows(spark, small):
    out = queries()["op4_quality_classifier"](spark, small).join(spark.read.parquet(f"{small}/labels.parquet"), "doc_id").where("held_out")
    n, right = out.count(), out.where("predicted = quality").count()
    assert n > 50 and right / n > 0.95
    assert all(0 <= r[0] <= 1 for r in out.select("score").collect())
    assert out.where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 0).count() == 0


def test_learner_equals_brute_force():
    rng = np.random.default_rng(5)
    rows = [(np.unique(rng.integers(0, 50, 8)).astype(np.int32), None, float(rng.random() < 0.5)) for _ in range(40)]
    rows = [(s, rng.random(len(s)).astype(np.float32), y) for s, _, y in rows]
    learnt = quality_classifier.Learner().fit(rows)
    a, b, l1, l2 = quality_classifier.ALPHA, quality_classifier.BETA, quality_classifier.L1, quality_classifier.L2
    z, n, bias = defaultdict(float), defaultdict(float), 1 << quality_classifier.BITS
    weight = lambda i: 0.0 if abs(z[i]) <= l1 else (math.copysign(l1, z[i]) - z[i]) / ((b + math.sqrt(n[i])) / a + l2)
    for _ in range(quality_classifier.EPOCHS):
        for slots, values, label in rows:
            x = dict(zip(slots.tolist(), values.tolist(), strict=True)) | {bias: 1.0}
            w = {i: weight(i) for i in x}
            p = 1 / (1 + math.exp(-sum(w[i] * x[i] for i in x)))
            for i in x:
                g = (p - label) * x[i]
                z[i] += g - (math.sqrt(n[i] + g * g) - math.sqrt(n[i])) / a * w[i]
                n[i] += g * g
    for i in [*range(50), bias]:
        assert learnt[i] == pytest.approx(weight(i), rel=1e-4, abs=1e-6)


def test_classifier_edges(spark, odd, nothing):
    labels = spark.createDataFrame([(5, 1), (5, 0), (9, 0), (3, None), (None, 1), (13, 1)], "doc_id long, quality int")
    model = quality_classifier.fit(odd, "doc_id", "text", labels, "doc_id", "quality", F.lit(True))
    out = {r["doc_id"]: r["score"] for r in quality_classifier.score(odd, "doc_id", "text", model).collect()}
    assert out[13] > out[9] and out[0] == out[1] == out[2] and all(0 < x < 1 for x in out.values())
    none = quality_classifier.fit(odd, "doc_id", "text", labels.where("false"), "doc_id", "quality", F.lit(True))
    assert {round(r["score"], 6) for r in quality_classifier.score(odd, "doc_id", "text", none).collect()} == {0.5}
    assert quality_classifier.score(nothing, "doc_id", "text", model).count() == 0
    again = quality_classifier.fit(odd.repartition(7), "doc_id", "text", labels, "doc_id", "quality", F.lit(True))
    assert again.blob == model.blob  # row order and partitions do not matter


# ---- personal data

EMAIL, IP = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD, PHONE = re.compile(r"[0-9]([\x20-]?[0-9])+"), re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def base_spans(x):
    digits = lambda s: re.sub("[^0-9]", "", s)
    out = [(m.start(), 0, m.end()) for m in EMAIL.finditer(x)]
    out += [(m.start(), 1, m.end()) for m in IP.finditer(x) if all(int(p) <= 255 for p in m.group().split("."))]
    out += [(m.start(), 2, m.end()) for m in CARD.finditer(x) if 12 <= len(digits(m.group())) <= 19 and pii.luhn(digits(m.group()))]
    out += [(m.start(), 3, m.end()) for m in PHONE.finditer(x) if 9 <= len(digits(m.group())) <= 15]
    return sorted(out)


def test_base_spans_are_those_of_the_patterns(odd, nothing, documents):
    import random

    rnd = random.Random(4)
    for _ in range(4000):
        x = "".join(rnd.choice("a@.b-+(1 2)3:0é") for _ in range(rnd.randint(1, 60)))
        assert sorted((c.start, c.kind, c.end) for c in pii.candidates(x) if c.strict) == base_spans(x), x
    for df in (odd, documents):
        model = pii.fit_corpus(df, "text")
        got = {r["doc_id"]: r for r in pii.find(df, "doc_id", "text", model).collect()}
        for i, t in {(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()}:
            base = base_spans(t or "")
            text = ",".join(f"{pii.KINDS[k]}:{a}:{b}" for a, k, b in base)
            assert got[i]["base_sha256"] == hashlib.sha256(text.encode()).hexdigest()
            assert [got[i][f"n_{k}"] for k in pii.KINDS] == [sum(x[1] == j for x in base) for j in range(4)]
            assert set(filter(None, text.split(","))) <= set(got[i]["spans"].split(","))
    assert pii.find(nothing, "doc_id", "text", pii.fit_corpus(nothing, "text")).count() == 0


def test_the_method_adds_variants_and_redacts(documents):
    model = pii.fit_corpus(documents, "text")
    added = lambda x: pii.joined(pii.spans(x, model)[1])
    assert added("call (555) 123-4567 now") == "phone:5:19"
    assert added("mail bob [at] mail.example [dot] org") == ""
    assert added("mail bob at example dot com please") == "email:5:27"
    assert added("order no 123-456-7890x") == "" and added("we met at the dot com") == ""
    assert pii.redact("a@b.example.com, +49 (30) 1234-5678.", model) == "<EMAIL>, <PHONE>."
    assert pii.redact(None, model) is None and pii.redact("clean", model) == "clean"


def test_spans_equal_brute_force(documents):
    """Every variant against every base span, and its verdict from the weights by hand."""
    rows = [t or "" for (t,) in documents.select("text").collect()] + ["call (555) 123-4567 or +1 (555) 123-4567 x", "write bob at example dot com", "tel 212 555 0188 fax (212) 555-0199"]
    model = pii.fit_corpus(documents, "text")
    for x in rows:
        base, every = pii.spans(x, model)
        wanted = list(base)
        for c in pii.candidates(x):
            if c.strict or c.votes[0] == pii.NO or any(c.start < b.end and b.start < c.end for b in base):
                continue
            inputs = [1, c.votes[0] == pii.ABSTAIN, *(c.kind == k for k in range(4)), *(v == pii.YES for v in c.votes), *(v == pii.NO for v in c.votes)]
            for have, n in zip(c.seen, (pii.SHAPES, pii.NEARBY, pii.NEARBY), strict=True):
                inputs += [have == v for v in range(1, n)]
            if 1 / (1 + math.exp(-sum(float(a) * b for a, b in zip(inputs, model.weights, strict=True)))) >= pii.LEAST:
                wanted.append(c)
        assert {(c.start, c.end, c.kind) for c in every} == {(c.start, c.end, c.kind) for c in wanted}


def test_labelers_reliabilities_are_found():
    rng = np.random.default_rng(2)
    n = 30_000
    real = rng.random(n) < 0.6
    right = np.array([0.95, 0.85, 0.9, 0.8, 0.7])
    votes = np.where(rng.random((n, 5)) < right, real[:, None], ~real[:, None]).astype(int)
    votes[rng.random((n, 5)) < 0.2] = pii.ABSTAIN
    votes[:, 0] = np.where(votes[:, 0] == pii.ABSTAIN, rng.integers(0, 2, n), votes[:, 0])
    patterns, times = np.unique(votes, axis=0, return_counts=True)
    share, table = pii.reliabilities(patterns, times.astype(float))
    assert abs(share[0] - 0.6) < 0.05
    assert np.abs(table[1:, 1, pii.YES] - right[1:]).max() < 0.05 and np.abs(table[1:, 0, pii.NO] - right[1:]).max() < 0.05
    # what stands beside a span enters its verdict
    kinds, seen = np.full(4000, 3), np.zeros((4000, 3), int)
    votes = np.tile([pii.ABSTAIN, 1, 2, 1, 1], (4000, 1))
    votes[2000:] = [pii.ABSTAIN, 0, 0, 0, 0]
    seen[:2000, 1], seen[2000:, 1] = 3, 4
    model = pii.fit(kinds, votes, seen, np.ones(4000))
    between = (pii.ABSTAIN, 1, 2, 0, 1)
    p = lambda word: model.probability(pii.Candidate(0, 1, 3, False, between, (0, word, 0)))
    assert p(3) > p(0) > p(4)


def test_long_runs_take_linear_time():
    import time

    began = time.perf_counter()
    for x in ("1" * 200_000, "a" * 200_000, "a@" * 100_000, "+1" * 100_000, "1." * 100_000, "1 " * 100_000):
        pii.candidates(x)
    assert time.perf_counter() - began < 20


# ---- language model


def brute_model(rows, order):
    split = lambda t: [*WORD.findall((t or "").translate(LOWER)), "</s>"]
    raw, top = Counter(), Counter()
    for _, t in rows:
        words = split(t)
        raw.update(words)
        padded = ["<s>"] * (order - 1) + words
        top.update(tuple(padded[k : k + order]) for k in range(len(words)))
    levels = {order: top}
    for n in range(order - 1, 0, -1):
        levels[n] = Counter(g[1:] for g in levels[n + 1])
    cut, follow = {}, {}
    for n, grams in levels.items():
        kinds = Counter(grams.values())
        cut[n] = (0, *ngram_lm.discounts([kinds[1], kinds[2], kinds[3], kinds[4]]))
        follow[n] = defaultdict(lambda: [0, 0, 0, 0])
        for g, c in grams.items():
            x = follow[n][g[:-1]]
            x[0] += c
            x[min(c, 3)] += 1

    def p(g):
        if not g:
            return 1 / (len(raw) + 1)
        x = follow[len(g)].get(g[:-1])
        if not x:
            return p(g[1:])
        c = levels[len(g)].get(g, 0)
        return (max(c - cut[len(g)][min(c, 3)], 0) + sum(cut[len(g)][k] * x[k] for k in (1, 2, 3)) * p(g[1:])) / x[0]

    def score(t):
        words = split(t)
        padded = ["<s>"] * (order - 1) + words
        base = sum(math.log10((raw[w] + 0.1) / (sum(raw.values()) + 0.1 * (len(raw) + 1))) for w in words)
        return len(words), sum(raw[w] > 0 for w in words), base, sum(math.log10(p(tuple(padded[k : k + order]))) for k in range(len(words)))

    return score, p, raw


@pytest.mark.parametrize("bits", [2, 4])
def test_coded_facts_come_back(bits):
    values = np.array([0, 1, 2, 3, 14, 15, 16, 255, 70_000, 0, 1], np.int64)
    at = np.array([8, 0, 10, 5, 4, 8])
    assert ngram_lm._decoded(at, bits, *ngram_lm.unpack(ngram_lm.pack(ngram_lm._coded(values, bits)))).tolist() == values[at].tolist()


@pytest.mark.parametrize("buckets", [1, 3, 1000])
def test_hash_arrays_find_what_they_hold(buckets):
    key = np.unique(ngram_lm.mix(np.arange(300_000, dtype=np.uint64)))
    key = key[ngram_lm.bucket_of(key, buckets) == buckets - 1]
    count = np.arange(len(key)) % 7 + 1
    have = ngram_lm.HashArray(memoryview(ngram_lm.hash_array(key, [count], ngram_lm.COUNTS, buckets)), ngram_lm.COUNTS, buckets)
    hit, (found,) = have.find(key[::-1])
    assert hit.all() and (found == count[::-1]).mean() > 0.999
    other = ngram_lm.mix(np.arange(300_000, 600_000, dtype=np.uint64))
    other = other[ngram_lm.bucket_of(other, buckets) == buckets - 1]
    assert have.find(other)[0].sum() <= 3


def test_ranked_sorts_keys_that_differ_in_low_bits_only():
    key = np.array([5, 3, 5, 4, 3, 1 << 63, 4, 5], np.uint64)
    order, got = ngram_lm.ranked(key)
    assert got.tolist() == sorted(key.tolist()) and key[order].tolist() == got.tolist() and sorted(order) == list(range(8))


def test_model_in_several_buckets_equals_brute_force(documents, monkeypatch):
    monkeypatch.setattr(ngram_lm, "BUCKET_BYTES", 10_000)
    score, _, _ = brute_model([tuple(r) for r in documents.select("doc_id", "text").collect()], 3)
    model = ngram_lm.fit(documents, "text", 3)
    assert model.buckets > 1
    got = {r["doc_id"]: r["score"] for r in ngram_lm.score(documents, "doc_id", "text", model).collect()}
    for i, t in documents.select("doc_id", "text").collect():
        assert got[i] == pytest.approx(score(t)[3], rel=1e-9)


def test_a_model_of_many_files_keeps_none_open(documents, monkeypatch):
    monkeypatch.setattr(ngram_lm, "BUCKET_BYTES", 100_000)
    model = ngram_lm.fit(documents, "text", 2)
    texts = pa.array([r["text"] for r in documents.select("text").collect()], pa.string())
    grams = np.concatenate([ngram_lm.contexts(*ngram_lm.tokens(t), 2) for t in ngram_lm.slices(texts)])
    found = []
    for most in (30_000, 3):
        monkeypatch.setattr(ngram_lm, "MAPS", most)
        mapped = ngram_lm.Mapped(model)
        before = len(os.listdir("/proc/self/fd"))
        found.append(mapped.probabilities(grams)[0])
        assert len(os.listdir("/proc/self/fd")) - before < 3
        assert len(mapped.parts) == 3 if most == 3 else len(mapped.parts) > 16
    assert (found[0] == found[1]).all()


@pytest.mark.parametrize("order", [2, 3])
def test_model_equals_brute_force(odd, documents, order):
    train = documents.where("doc_id % 3 <> 0").select("doc_id", "text")
    score, p, raw = brute_model([tuple(r) for r in train.collect()], order)
    model = ngram_lm.fit(train, "text", order)
    assert (model.words, model.tokens) == (len(raw), sum(raw.values()))
    for df in (documents, odd):
        texts = {(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()}
        got = {r["doc_id"]: r for r in ngram_lm.score(df, "doc_id", "text", model).collect()}
        for i, t in texts:
            n, known, base, s = score(t)
            assert (got[i]["n_tokens"], got[i]["n_known"]) == (n, known)
            assert got[i]["base_score"] == pytest.approx(base, rel=1e-9) and got[i]["score"] == pytest.approx(s, rel=1e-9)
    assert sum(p(("the", w)) for w in raw) + p(("the", "?")) == pytest.approx(1)


def test_model_edges(odd, nothing):
    model = ngram_lm.fit(nothing, "text")
    assert (model.words, model.tokens) == (0, 0)
    rows = ngram_lm.score(odd, "doc_id", "text", model).collect()
    assert len(rows) == len(TEXTS) and all(r["n_known"] == 0 and math.isfinite(r["score"]) for r in rows)
    assert ngram_lm.score(nothing, "doc_id", "text", ngram_lm.fit(odd, "text")).count() == 0


@pytest.mark.parametrize("order, size, held", [(3, 6 << 20, 4_000_000), (4, 20_000, 3_000), (5, 5_000, 20_000)])
def test_texts_scored_where_they_are_learnt_equal_brute_force(odd, documents, monkeypatch, order, size, held):
    monkeypatch.setattr(ngram_lm, "JOIN_BYTES", size)
    monkeypatch.setattr(ngram_lm, "JOIN_HELD", held)
    rows = documents.select("doc_id", "text").unionByName(odd.select("doc_id", "text"))
    learnt = rows.where("doc_id % 3 <> 0")
    score, _, raw = brute_model([tuple(r) for r in learnt.collect()], order)
    out, model = ngram_lm.fit_and_score(rows, "doc_id", "text", F.col("doc_id") % 3 != 0, order)
    assert (model.words, model.tokens) == (len(raw), sum(raw.values())) and (model.buckets > 1) == (size < 1 << 20)
    want = sorted(((r["doc_id"] is None, r["doc_id"], *score(r["text"])) for r in rows.collect()), key=lambda x: (x[0], x[1] or 0, x[5]))
    got = sorted(((r["doc_id"] is None, *r) for r in out.collect()), key=lambda x: (x[0], x[1] or 0, x[5]))
    assert [x[:4] for x in got] == [x[:4] for x in want]
    for k in (4, 5):
        assert [x[k] for x in got] == pytest.approx([x[k] for x in want], rel=1e-9)


def test_joint_scores_of_edges(odd, nothing):
    out, model = ngram_lm.fit_and_score(odd, "doc_id", "text", F.lit(None).cast("boolean"))
    rows = out.collect()
    assert (model.words, model.tokens) == (0, 0)
    assert len(rows) == len(TEXTS) and all(r["n_known"] == 0 and math.isfinite(r["score"]) for r in rows)
    assert ngram_lm.fit_and_score(nothing, "doc_id", "text", F.lit(True))[0].count() == 0


def test_query_keeps_no_longer_n_gram_on_disk(spark, tiny, tmp_path, monkeypatch):
    from repsample.llm import shared

    monkeypatch.setattr(shared, "shared_dir", lambda spark: f"file://{tmp_path}")
    assert queries()["op1_lm_scoring"](spark, tiny).count() > 0
    (model,) = (d for d in tmp_path.iterdir() if d.name.startswith("language-model-") and any(x.name.startswith("words-") for x in d.iterdir()))
    assert {x.name.split("-")[0] for x in model.iterdir() if not x.name.startswith(".")} == {"words", "2", "common"}


@pytest.mark.parametrize("common", [0, 3, 100])
def test_coded_words_come_back(common):
    words = ngram_lm.mix(np.arange(50, dtype=np.uint64))
    coder = ngram_lm.Coder(ngram_lm.mix(np.arange(20, 20 + common, dtype=np.uint64)))
    columns, ranks = [np.array([0, 49, 21, 21]), np.array([20, 0, 3, 49])], coder.ranks(words)
    for fact in ([0, 255, 256, 1 << 24], [0, 0, 0, 0], [1 << 63, 5, 1 << 32, 7]):
        grams, (got,) = coder.unpack(coder.pack(words, ranks, columns, [np.array(fact, np.uint64)]), 2)
        assert (grams == np.stack([words[c] for c in columns], axis=1)).all() and got.tolist() == fact
    assert [x.tolist() for x in ngram_lm.unsqueezed(ngram_lm.squeezed([np.zeros(0, np.int64)]))] == [[]]


def test_query_scores_with_four_words_of_context(spark, tiny, documents):
    got = {r["doc_id"]: r for r in queries()["op1_lm_scoring"](spark, tiny).collect()}
    texts = [tuple(r) for r in documents.select("doc_id", "text").collect()]
    score, _, _ = brute_model([(i, t) for i, t in texts if not got[i]["held_out"]], 5)
    for i, t in texts:
        assert got[i]["score"] == pytest.approx(score(t)[3], rel=1e-9)


def test_held_out_texts_are_likelier_than_under_the_base(spark, small):
    out = queries()["op1_lm_scoring"](spark, small).where("held_out").agg(F.sum("score"), F.sum("base_score"), F.min("train_tokens"), F.max("train_tokens")).first()
    assert out[0] > out[1] and out[2] == out[3] > 0


# ---- Jaccard join


def shingles(t):
    words = WORD.findall((t or "").translate(LOWER))
    return frozenset(tuple(words[k : k + 5]) for k in range(len(words) - 4)) if len(words) >= 5 else frozenset([tuple(words)] if words else [])


def brute_components(rows):
    sets = [(i, shingles(t)) for i, t in rows]
    parent = list(range(len(sets)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    where = defaultdict(list)
    for j, (_, s) in enumerate(sets):
        shared = Counter(x for g in s for x in where[g])
        for g in s:
            where[g].append(j)
        for x, n in shared.items():
            if 100 * n >= 75 * (len(s) + len(sets[x][1]) - n):
                parent[root(j)] = root(x)
    least = {}
    for j, (i, _) in enumerate(sets):
        if i is not None:
            least[root(j)] = min(least.get(root(j), i), i)
    return sorted((str(i), len(s), str(least.get(root(j)) if s else i)) for j, (i, s) in enumerate(sets))


def joined(df):
    return sorted((str(r["doc_id"]), r["n_shingles"], str(r["component_id"])) for r in jaccard_join.joined(df, "doc_id", "text").collect())


def test_join_equals_brute_force(documents, odd, nothing):
    for df in (documents, odd):
        assert joined(df) == brute_components([tuple(r) for r in df.select("doc_id", "text").collect()])
    assert joined(nothing) == []


def near_copies(seed, groups, size, words):
    rng = np.random.default_rng(seed)
    rows, i = [], 0
    for _ in range(groups):
        first = [f"t{x}" for x in rng.integers(0, 5000, words)]
        for _ in range(size):
            own = list(first)
            for at in rng.integers(0, words, rng.integers(0, max(2, words // 14))):
                own[at] = f"u{rng.integers(0, 10**6)}"
            rows.append((i, " ".join(own[: rng.integers(int(words * 0.8), words + 1)])))
            i += 1
    return rows


def test_no_link_is_lost_near_the_threshold(spark):
    # many pairs just above and below it, of sizes on both sides of every band's end
    rows = [(1000 * k + i, t) for k, w in enumerate((7, 12, 20, 40, 90, 128, 170, 300, 515)) for i, t in near_copies(k, 4, 9, w)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    assert joined(df) == brute_components(rows)


def test_a_shared_passage_links_nothing(spark):
    rng = np.random.default_rng(3)
    passage = " ".join(f"p{k}" for k in range(60))
    rows = [(i, passage + " " + " ".join(f"x{v}" for v in rng.integers(0, 10**6, 90))) for i in range(60)]
    rows += [(100 + i, t) for i, t in near_copies(9, 1, 50, 200)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    assert joined(df) == brute_components(rows)


def test_blocks_of_a_long_list_cover_every_pair(monkeypatch):
    monkeypatch.setattr(jaccard_join, "BLOCK", 8)
    nodes = np.arange(100, 130, dtype=np.int64)
    blobs = [(nodes.tobytes(), np.ones(30, np.uint32).tobytes(), np.full(30, 5, np.uint64).tobytes())]
    covered = set()
    for batch in jaccard_join._bucket_lists(blobs):
        for a, b in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            covered |= {(x, y) for x in a for y in (b or a) if x < y} | {(y, x) for x in a for y in b if y < x}
    assert len(covered) == 30 * 29 // 2


def test_list_rounds_leave_nothing_out():
    rng = np.random.default_rng(8)
    base = np.unique(rng.integers(0, 2**63, 200).astype(np.uint64))
    sets = [np.unique(np.concatenate([base[rng.random(200) > 0.12], rng.integers(0, 2**63, 14).astype(np.uint64)])) for _ in range(30)]
    offsets = np.concatenate([[0], np.cumsum(list(map(len, sets)))])
    sketch = jaccard_join.sketches(np.concatenate(sets), offsets)
    node, n, alone = np.arange(30), np.diff(offsets), np.zeros(30, bool)
    similar = {(i, j) for i in range(30) for j in range(i) if jaccard_join.similar(sets[i], sets[j])}
    assert similar
    comp = np.arange(30) // 3
    every = {(max(i, int(j)), min(i, int(j))) for a, b, _ in jaccard_join._list_work(node, comp, alone, n, sketch, "all") for i, j in zip(a.tolist(), b, strict=True)}
    assert {(i, j) for i, j in similar if comp[i] != comp[j]} <= every and all(comp[i] != comp[j] for i, j in every)
    forest = {x for a, b, _ in jaccard_join._list_work(node, node, alone, n, sketch, "forest") for x in a.tolist()}
    assert {x for pair in similar for x in pair} <= forest  # every node with a partner has a pair
    right = np.arange(30) % 2 == 1
    sides = {(max(i, int(j)), min(i, int(j))) for a, b, _ in jaccard_join._list_work(node, node, right, n, sketch, "all") for i, j in zip(a.tolist(), b, strict=True)}
    assert {(i, j) for i, j in similar if right[i] != right[j]} <= sides and all(right[i] != right[j] for i, j in sides)


def test_too_coarse_bands_are_found_and_redone(monkeypatch):
    # partitions where the sets are far too small for them: what fails is told, and redone it holds
    monkeypatch.setattr(jaccard_join, "FINE", 1)
    rng = np.random.default_rng(1)
    told = 0
    for _ in range(200):
        a = np.unique(rng.integers(0, 2**63, int(rng.integers(2, 60))).astype(np.uint64))
        b = a[rng.random(len(a)) > 0.15]
        if len(b) and jaccard_join.similar(a, b):
            both, offsets = np.concatenate([a, b]), np.array([0, len(a), len(a) + len(b)])
            sig, of, bad = jaccard_join.signatures(both, offsets)
            if bad:
                told += 1
                sig, of, bad = jaccard_join.signatures(both, offsets, frozenset(bad))
                assert not bad
            assert set(sig[of == 0]) & set(sig[of == 1])
    assert told


def test_signatures_keep_their_promise():
    # any two sets within the distance share one, drawn at random around the threshold
    rng = np.random.default_rng(0)
    for _ in range(300):
        n = int(rng.integers(1, 700))
        a = np.unique(rng.integers(0, 2**63, n).astype(np.uint64))
        b = np.unique(np.concatenate([a[rng.random(len(a)) > rng.uniform(0, 0.25)], rng.integers(0, 2**63, int(len(a) * rng.uniform(0, 0.25))).astype(np.uint64)]))
        if len(b) and jaccard_join.similar(a, b):
            sig, of, _ = jaccard_join.signatures(np.concatenate([a, b]), np.array([0, len(a), len(a) + len(b)]))
            assert set(sig[of == 0]) & set(sig[of == 1])


# ---- packing


def check_packing(rows, lengths, longest):
    assert all(0 < r["size"] <= longest and r["bin_offset"] + r["size"] <= r["bin_length"] for r in rows)
    bins = defaultdict(list)
    for r in rows:
        bins[r["shard"], r["bin"]].append(r)
    for own in bins.values():
        own.sort(key=lambda r: r["bin_offset"])
        at = 0
        for r in own:
            assert r["bin_offset"] == at
            at += r["size"]
        assert own[0]["bin_length"] == min(x for x in lengths if x >= at)  # cut down to its contents
    return bins


def test_packing_places_every_token_once(odd, nothing, documents):
    for df in (odd, documents):
        lengths = packing.token_lengths(df, "doc_id", "text", *ranks())
        want = Counter((r["doc_id"], r["n_tokens"]) for r in lengths.collect())
        assert {(i, len(byte_bpe.encoder(*ranks()).encode_ordinary(t or "")) + 1) for i, t in df.select("doc_id", "text").collect()} == set(want)
        rows = packing.packed(lengths, "doc_id", (64, 256, 1024), 50).collect()
        check_packing(rows, (64, 256, 1024), 1024)
        got = defaultdict(int)
        for r in rows:
            got[r["doc_id"]] += r["size"]
        assert got == {i: sum(n * k for (j, n), k in want.items() if j == i) for i, _ in want}
        assert sorted(map(tuple, packing.packed(lengths.repartition(5), "doc_id", (64, 256, 1024), 50).collect()), key=str) == sorted(map(tuple, rows), key=str)
    assert packing.packed(packing.token_lengths(nothing, "doc_id", "text", *ranks()), "doc_id").count() == 0


def test_tiny_packings_against_the_cheapest():
    """Every way to share out a few pieces among bins: best fit is never far from the cheapest."""

    def partitions(items):
        if not items:
            yield []
            return
        for rest in partitions(items[1:]):
            yield [[items[0]], *rest]
            for k in range(len(rest)):
                yield [*rest[:k], [items[0], *rest[k]], *rest[k + 1 :]]

    rng = np.random.default_rng(3)
    lengths = (8, 16, 32)
    price = lambda total: packing.cost(next(x for x in lengths if x >= total))
    worst = 0.0
    for _ in range(60):
        sizes = np.sort(rng.integers(1, 33, 6))[::-1]
        best = min(sum(price(sum(b)) for b in p) for p in partitions(sizes.tolist()) if all(sum(b) <= 32 for b in p))
        worst = max(worst, sum(map(packing.cost, packing.pack(sizes, lengths)[2])) / best)
    assert worst < 1.5


def test_packing_is_close_to_full():
    rng = np.random.default_rng(0)
    sizes = np.sort(np.minimum(rng.lognormal(5.5, 1.1, 20_000).astype(int) + 1, 8192))[::-1]
    of, offset, final = packing.pack(sizes)
    assert sizes.sum() / sum(final) > 0.97
    plain = packing.pack(sizes, [8192])[2]
    price = lambda x: sum(map(packing.cost, x))
    assert price(final) < price(plain)  # several lengths cost less than the longest alone
    assert packing.pack(np.zeros(0, int))[2] == []
