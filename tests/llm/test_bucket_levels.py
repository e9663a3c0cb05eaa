"""What a bucket of op1's n-grams sorts and counts, without Spark."""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

from repsample.llm import ngram_lm

ORDER = 5


@pytest.mark.parametrize("high_bits", [3, 50])
def test_only_contexts_of_several_rows_are_sorted_and_counts_are_those_of_brute_force(high_bits):
    draw = np.random.default_rng(7)
    few = draw.integers(0, 3, (ORDER, 400)).astype(np.uint32)
    alone = (np.arange(ORDER * 600).reshape(ORDER, 600) + 10).astype(np.uint32)
    columns = list(np.concatenate([few, alone], axis=1))
    if high_bits > 32:  # too wide for one number of 64 bits
        columns = [c.astype(np.uint64) << np.uint64(high_bits - 12) for c in columns]
    seen = (np.arange(1000) % 4 > 0).astype(np.int64)
    found, once = ngram_lm.levels(columns, seen)
    rows = list(zip(*(c.tolist() for c in columns), strict=True))
    grams = Counter(r for r, s in zip(rows, seen, strict=True) if s)
    for n in range(ORDER, 2, -1):
        x = found[n]
        assert x.rows.max() < 400  # before, every row was sorted at every order
        several = Counter(r[-n:-1] for r in rows)
        assert set(x.rows.tolist()) == {k for k, r in enumerate(rows) if several[r[-n:-1]] > 1}
        want = Counter(r[-n:] for r in grams.elements()) if n == ORDER else Counter(g[1:] for g in last)
        assert {rows[x.rows[k]][-n:]: c for k, c in zip(x.grams, x.count.tolist(), strict=True) if c} == {g: c for g, c in want.items() if several[g[:-1]] > 1}
        assert [rows[x.rows[k]][-n:-1] for k in x.grams[x.contexts]] == sorted({rows[k][-n:-1] for k in x.rows}, key=[rows[x.rows[k]][-n:-1] for k in x.grams].index)
        last = set(want)
    assert Counter(r[-3:] for r, k in zip(rows, once, strict=True) if k) == Counter(last)


def test_words_are_hashed_alike_wherever_they_stand():
    texts = ["", "Aa aA\tbcdefgh\n", "bcdefgh bcdefghi", "bcdefghijklmnopqrstuvw  bcdefghijklmnopqrstuvx", " ", "é\x00 é", "aa", "bcdefghijklmnopqrstuvw", ""]
    (t,) = ngram_lm.slices(pa.array(texts))
    token, sizes = ngram_lm.padded(t, ORDER)
    words = [w for x in texts for w in [*["<s>"] * (ORDER - 1), *(x.encode().lower() for x in re.findall(r"[^\x20\x09-\x0D]+", x)), "</s>"]]
    assert sizes.sum() == len(token) == len(words)
    assert len(set(zip(token.tolist(), words, strict=True))) == len(set(token.tolist())) == len(set(words))
    hashes = ngram_lm.text_hashes(token, sizes)
    assert hashes[0] == hashes[4] == hashes[8] and len(set(hashes.tolist())) == len(texts) - 2
    (empty,) = ngram_lm.slices(pa.array(["", None]))
    assert ngram_lm.padded(empty, ORDER)[1].tolist() == [ORDER, ORDER]


@pytest.mark.parametrize("common", [0, 3, 40])
def test_numbers_of_several_blobs_stand_for_the_same_words(common):
    words = ngram_lm.mix(np.arange(50, dtype=np.uint64))
    coder = ngram_lm.Coder(words[:common])
    draw, blobs, want = np.random.default_rng(3), [], []
    for part in range(3):
        token = words[draw.integers(0, 50, 200)]
        number, rare = coder.numbers(token)
        assert (np.concatenate([coder.common, rare])[number] == token).all()
        blobs.append(coder.coded(rare, np.stack([number[:100], number[100:]]).astype(np.int32), [np.full(100, part)]))
        want.append(np.stack([token[:100], token[100:]]))
    columns, listed, facts = coder.joined(blobs, 2)
    assert (listed[np.stack(columns)] == np.concatenate(want, axis=1)).all() and len(set(listed.tolist())) == len(listed)
    assert [f[0].tolist() for f in facts] == [[k] * 100 for k in range(3)]


def test_words_that_share_many_bits_keep_their_own_facts():
    key = np.sort(np.concatenate([k := ngram_lm.mix(np.arange(40, dtype=np.uint64)), k ^ np.uint64(1 << 30)]))
    facts = [np.arange(len(key)) + f for f in range(len(ngram_lm.FIELDS))]
    have = ngram_lm.HashArray(memoryview(ngram_lm.hash_array(key, facts, ngram_lm.WORDS, 1)), ngram_lm.WORDS, 1)
    hit, found = have.find(key)
    assert hit.all() and [f.tolist() for f in found] == [f.tolist() for f in facts]  # with 24 bits, the words of a pair were one
