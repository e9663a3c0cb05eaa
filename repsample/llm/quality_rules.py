"""Quality rules as weak supervision.

Every rule looks at counts of a text and votes keep, reject or abstain.  Each kind of defect has
several graded rules that see it in different ways, so that votes can confirm or overrule one
another.  Nobody knows the rules' accuracies: expectation-maximisation estimates, for a hidden good
or bad class, how often each rule gives each vote, and a text's posterior probability of being good
replaces the demand that all rules pass.  Votes are packed into one pattern number; Spark counts
the patterns over all texts, so the estimation sees at most ``3 ** len(RULES)`` weighted rows
whatever the input size.

Null and empty texts have no words: all counts are 0, every rule but the one on length abstains,
and the base rule (fewer than 50 words) rejects them.  Repeated rows count as often as they occur.
An empty table gives an empty result.  Only the two named columns are read.  The result does not
depend on row order.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from repsample.llm.shared import arrow_map, kind_of, written
from repsample.llm.words import Texts, mix, pair_hash, slices, windows

KEEP, REJECT, ABSTAIN = 1, 0, 2
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_letters", "n_marks", "n_wide", "n_symbol_words", "n_caps_words", "n_same_words")
_SYMBOL, _UPPER, _LETTER, _MARK, _BODY, _WIDE = (np.zeros(256, bool) for _ in range(6))
_SYMBOL[list(b"#*$%&|<>")] = True
_UPPER[65:91] = True
_LETTER[65:91] = _LETTER[97:123] = True
_MARK[list(b"!?")] = True
_BODY[:] = (np.arange(256) & 0xC0) != 0x80
_WIDE[:] = np.arange(256) >= 0xC0  # the first byte of a character beyond ASCII


def text_counts(texts: Texts) -> dict[str, np.ndarray]:
    """The counts of every text of a slice, over its whole bytes."""
    data, n = texts.data, len(texts)
    mask = texts.word_mask()
    begins, ends, doc = texts.words(mask)
    prefix = texts.prefix_hash(lower=False)
    words = texts.span_hash(prefix, begins, ends)
    out = {
        "n_words": np.bincount(doc, minlength=n),
        "word_chars": texts.sums(mask & _BODY[data]),
        "n_symbols": texts.sums(_SYMBOL[data]),
        "n_upper": texts.sums(_UPPER[data]),
        "n_letters": texts.sums(_LETTER[data]),
        "n_marks": texts.sums(_MARK[data]),
        "n_wide": texts.sums(_WIDE[data]),
    }
    inside = lambda flags: (lambda total: total[ends] - total[begins])(np.concatenate([[0], np.cumsum(flags[data])]))
    caps, letters = inside(_UPPER), inside(_LETTER)
    out["n_symbol_words"] = np.bincount(doc[inside(_SYMBOL) > 0], minlength=n)
    out["n_caps_words"] = np.bincount(doc[(letters > 1) & (caps == letters)], minlength=n)
    same = np.zeros(len(words), bool)
    same[1:] = (words[1:] == words[:-1]) & (doc[1:] == doc[:-1])
    out["n_same_words"] = np.bincount(doc[same], minlength=n)
    # lines that have a word, and those of them that are new in their text
    ends_at = np.union1d(np.flatnonzero(data == 10), texts.offsets[1:][texts.offsets[1:] > texts.offsets[:-1]] - 1)
    line_of_word = np.searchsorted(ends_at, begins, side="left")
    lines = np.unique(line_of_word)
    line_end = ends_at[lines]
    line_begin = np.where(lines > 0, ends_at[np.maximum(lines - 1, 0)] + 1, 0)
    line_doc = np.searchsorted(texts.offsets, line_begin, side="right") - 1
    line_stop = np.where(data[line_end] == 10, line_end, line_end + 1) if len(lines) else line_end
    keys = pair_hash(texts.span_hash(prefix, line_begin, line_stop), line_doc.astype(np.uint64))
    first = np.unique(keys, return_index=True)[1]
    out["n_lines"] = np.bincount(line_doc, minlength=n)
    out["n_dup_lines"] = out["n_lines"] - np.bincount(line_doc[first], minlength=n)
    # words inside a window of three that its text holds twice or more
    grams, at = windows(words, doc, 3)
    _, inverse, times = np.unique(pair_hash(grams, mix(doc[at].astype(np.uint64))), return_inverse=True, return_counts=True)
    again = at[times[inverse] > 1]
    covered = np.zeros(len(words), bool)
    for k in range(3):
        covered[again + k] = True
    out["n_repeat_words"] = np.bincount(doc[covered], minlength=n)
    return {k: out[k].astype(np.int64) for k in COUNTS}


@dataclass(frozen=True)
class Rule:
    """Votes by the ratio of sums of counts: reject beyond ``reject``, keep within ``keep``, abstain
    between, and where the bottom is 0."""

    name: str
    top: tuple[str, ...]
    bottom: str
    keep: float
    reject: float
    low: bool = False

    def votes(self, c: dict[str, np.ndarray]) -> np.ndarray:
        ratio = sum(c[k] for k in self.top) / (np.maximum(c[self.bottom], 1) if self.bottom else 1.0)
        if self.low:
            vote = np.where(ratio < self.reject, REJECT, np.where(ratio >= self.keep, KEEP, ABSTAIN))
        else:
            vote = np.where(ratio > self.reject, REJECT, np.where(ratio <= self.keep, KEEP, ABSTAIN))
        return np.where(c[self.bottom] > 0, vote, ABSTAIN) if self.bottom else vote


RULES = (
    # too short, or words of no usual length
    Rule("enough words", ("n_words",), "", 80, 50, low=True),
    Rule("short enough words", ("word_chars",), "n_words", 6.2, 7.0),
    Rule("long enough words", ("word_chars",), "n_words", 4.5, 4.2, low=True),
    # repetition by windows, lines and neighbours
    Rule("few repeated windows", ("n_repeat_words",), "n_words", 0.08, 0.20),
    Rule("few repeated lines", ("n_dup_lines",), "n_lines", 0.10, 0.25),
    Rule("few doubled words", ("n_same_words",), "n_words", 0.01, 0.05),
    # symbols by word, by character, by words that hold one, and as what letters leave
    Rule("few symbols a word", ("n_symbols",), "n_words", 0.05, 0.15),
    Rule("few symbols a character", ("n_symbols",), "word_chars", 0.01, 0.05),
    Rule("few words with symbols", ("n_symbol_words",), "n_words", 0.05, 0.20),
    Rule("mostly letters", ("n_letters", "n_wide"), "word_chars", 0.93, 0.85, low=True),
    # shouting by letters, by words and by marks
    Rule("few capitals", ("n_upper",), "n_letters", 0.10, 0.30),
    Rule("few words in capitals", ("n_caps_words",), "n_words", 0.05, 0.25),
    Rule("few marks", ("n_marks",), "n_words", 0.05, 0.20),
)


def pattern(c: dict[str, np.ndarray]) -> np.ndarray:
    code = np.zeros(len(c["n_words"]), np.int64)
    for rule in RULES:
        code = code * 3 + rule.votes(c)
    return code


def unpack(codes: np.ndarray) -> np.ndarray:
    """Pattern numbers as a matrix of votes, a column for each rule."""
    return np.stack([codes // 3**k % 3 for k in range(len(RULES))][::-1], axis=1)


@dataclass(frozen=True)
class Model:
    """``good``: the share of good texts; ``reject``: rule x class (bad, good), how often the rule
    rejects where it votes.  An abstention says nothing about the class."""

    good: float
    reject: np.ndarray

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        score = [np.log(p) + (votes == REJECT) @ np.log(self.reject[:, k]) + (votes == KEEP) @ np.log1p(-self.reject[:, k]) for k, p in ((0, 1 - self.good), (1, self.good))]
        return 1 / (1 + np.exp(np.clip(score[0] - score[1], -700, 700)))

    def accuracies(self) -> np.ndarray:
        """For each rule the probability that a vote names the class."""
        return (1 - self.good) * self.reject[:, 0] + self.good * (1 - self.reject[:, 1])


#: Where estimation starts, and the pseudo-rows that hold it there, as a share of all rows and the
#: same for both classes: enough to keep the classes from changing places, little beside the data.
START_GOOD, START_REJECT, PRIOR = 0.90, (0.40, 0.02), 0.03


def fit(votes: np.ndarray, weights: np.ndarray, rounds: int = 60) -> Model:
    """Expectation-maximisation over weighted vote patterns.  The prior is a share of the rows, so
    it means the same at every input size and a rule that never votes keeps its start."""
    model = Model(START_GOOD, np.tile(np.array(START_REJECT), (votes.shape[1], 1)))
    total = float(weights.sum())
    if not total:
        return model
    for _ in range(rounds):
        p = model.posterior(votes)
        reject = np.empty_like(model.reject)
        for k, share in ((0, weights * (1 - p)), (1, weights * p)):
            fired = (votes == REJECT).T @ share
            voted = (votes != ABSTAIN).T @ share
            reject[:, k] = (fired + PRIOR * total * START_REJECT[k]) / (voted + PRIOR * total)
        model = Model(float((weights @ p + PRIOR * total * START_GOOD) / (total * (1 + PRIOR))), np.clip(reject, 1e-6, 1 - 1e-6))
    return model


def measured(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, counts, pattern) of every text."""

    def run(b):
        rows = [text_counts(t) for t in slices(b.column(1))]
        c = {k: np.concatenate([r[k] for r in rows]) for k in COUNTS}
        return pa.record_batch([b.column(0), *(pa.array(c[k]) for k in COUNTS), pa.array(pattern(c).astype(np.int32))], names=[id_col, *COUNTS, "pattern"])

    return arrow_map(df.select(id_col, text_col), run, f"`{id_col}` {kind_of(df, id_col)}, {', '.join(f'{k} bigint' for k in COUNTS)}, pattern int")


def keep_array(texts: pa.Array, model: Model, least: float = 0.5) -> pa.Array:
    """The verdict on every text of an Arrow column."""
    found = []
    for t in slices(texts):
        c = text_counts(t)
        failed = (c["n_words"] < 50) | (100 * c["n_repeat_words"] > 50 * c["n_words"])
        found.append(~failed & (model.posterior(unpack(pattern(c))) >= least))
    return pa.array(np.concatenate(found) if found else np.zeros(0, bool))


def fit_patterns(rows: DataFrame) -> Model:
    """The model of a measured table; at most ``3 ** len(RULES)`` rows reach the driver, some hundreds as a rule."""
    counted = rows.groupBy("pattern").count().orderBy("pattern").collect()
    return fit(unpack(np.array([r[0] for r in counted], np.int64).reshape(-1)) if counted else np.zeros((0, len(RULES)), int), np.array([r[1] for r in counted], float))


def judged(df: DataFrame, id_col: str, text_col: str, least: float = 0.5) -> DataFrame:
    """(id, counts, base_failed, posterior, kept) of every text.  The counts are written to the
    shared folder once, so the texts are read once."""
    rows = written(measured(df, id_col, text_col), "quality-counts")
    model = fit_patterns(rows)

    def run(b):
        at = b.schema.get_field_index("pattern")
        return b.append_column("posterior", pa.array(np.round(model.posterior(unpack(b.column(at).to_numpy())), 9)))

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields)
    rows = arrow_map(rows, run, f"{kinds}, posterior double")
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return rows.withColumn("base_failed", failed).withColumn("kept", ~failed & (F.col("posterior") >= least))
