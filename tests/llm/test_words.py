import re

import numpy as np
import pyarrow as pa
from hypothesis import given, settings
from hypothesis import strategies as st

from repsample.llm.words import slices, windows, word_hashes

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
TEXT = st.lists(st.one_of(st.none(), st.text("aAbB \n\t\x0b\x0c\r\u00e9\u00a0\U0001f600.", max_size=40)), max_size=8)


@settings(max_examples=150, deadline=None)
@given(TEXT, st.sampled_from([1, 7, 1 << 20]))
def test_words_are_those_of_the_pattern(texts, limit):
    found, of = {}, []
    for t in slices(pa.array(texts, pa.string()), limit):
        h, doc = word_hashes(t)
        of += list(zip((doc + t.first).tolist(), h.tolist(), strict=True))
    wanted = [(i, w.translate(LOWER)) for i, x in enumerate(texts) for w in WORD.findall(x or "")]
    assert [i for i, _ in of] == [i for i, _ in wanted]
    for (_, h), (_, w) in zip(of, wanted, strict=True):
        assert found.setdefault(w, h) == h
    assert len(set(found.values())) == len(found)


def test_sliced_columns_and_windows():
    column = pa.array(["zz", "a b c", "b c", None, "a b c"]).slice(1)
    (t,) = slices(column)
    h, doc = word_hashes(t)
    grams, at = windows(h, doc, 2)
    assert len(t) == 4 and doc[at].tolist() == [0, 0, 1, 3, 3] and grams[1] == grams[2] == grams[4]
    assert windows(h, doc, 4)[0].size == 0 and list(slices(pa.array([], pa.string()))) == []
    assert np.array_equal(h[:3], h[-3:])
