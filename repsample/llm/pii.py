r"""Personal data by weak supervision.

Spans come from regular expressions: strict forms (the base spans) and looser variants such as a
spelled-out mail address, a bracketed phone number or a long internet address.  Five labelers
look at every candidate and vote real, not real, or abstain: the strict form itself, a gazetteer
(mail suffixes, address ranges, issuer digits, dialling codes), the words before it, its edges,
and the variety of its digits.  Expectation-maximisation over the counted vote patterns of all
texts estimates how reliable each labeler is; its posteriors train a logistic span classifier that
sees what the labelers do not: the hashed words before and after a span and how the span is made.
Strict spans always stay; a variant joins them where the classifier gives it at least ``LEAST``
and it overlaps no strict span.  The patterns that Spark counts are at most
``4 * 3**5 * SHAPES * NEARBY**2`` rows, so the estimation has a fixed size; with no candidate at
all the starting model holds.

Offsets are code points, ends exclusive.  Null and empty texts have no spans.  Texts are read
whole; work is linear in their length.  Repeated rows give equal results, an empty table an empty
one, and only the two named columns are read.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from bisect import bisect_left
from dataclasses import dataclass
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from repsample.llm.shared import arrow_map, kind_of

KINDS = ("email", "ip", "card", "phone")
YES, NO, ABSTAIN = 1, 0, 2
LEAST = 0.8
SHAPES, NEARBY = 16, 16  # how many kinds of spans, and of words beside them, the classifier tells apart
LABELERS = ("strict form", "gazetteer", "context", "edges", "digit variety")

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
_DIGIT = re.compile(r"[0-9]")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_NOT_DIGIT = re.compile(r"[^0-9]+")
_WORDS = re.compile(r"[^\W\d_]+")
#: Variants that the strict forms leave out.
_SPELLED = re.compile(r"[A-Za-z0-9._%+-]{1,64}(?: at |\s?[\[(]at[\])]\s?)[A-Za-z0-9-]{1,63}(?:(?: dot |\s?[\[(]dot[\])]\s?)[A-Za-z0-9-]{2,63}){1,4}")
_LONG_IP = re.compile(r"(?<![0-9A-Fa-f:])(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}(?![0-9A-Fa-f:])")
_DOTTED_CARD = re.compile(r"(?<![0-9.])[0-9]{4}(?:\.[0-9]{4}){3}(?![0-9.])")
_BRACKET_PHONE = re.compile(r"(?<![0-9+.()-])(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9-])")

#: Gazetteers and context words: fixed values.
SUFFIXES = frozenset("com net org edu gov info io co uk de fr es eu it nl ch at be us ca au jp example test".split())
DIAL = frozenset("1 7 20 27 30 31 32 33 34 36 39 40 41 43 44 45 46 47 48 49 51 52 54 55 56 57 60 61 62 63 64 65 66 81 82 84 86 90 91 92 93 94 98".split())
FUNCTION_WORDS = frozenset("a an and are as at be by for from had he in is it me not of on or that the this to us was we with you".split())
NEAR = {"email": ("mail", "contact", "write", "reach"), "ip": ("ip", "host", "server", "address"), "card": ("card", "visa", "credit", "pay"), "phone": ("phone", "tel", "call", "fax", "mobile")}
FAR_FROM = ("version", "isbn", "invoice", "order", "part no", "build", "release", "doi")


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(reversed(digits)):
        n = ord(d) - 48
        total += n if k % 2 == 0 else n * 2 - 9 * (n > 4)
    return total % 10 == 0


def emails(text: str):
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        found = _DOMAIN.match(text, at + 1) if start < at else None
        if found:
            done = found.end()
            yield start, done
        at = text.find("@", max(at + 1, done))


@dataclass(frozen=True)
class Candidate:
    start: int
    end: int
    kind: int
    strict: bool
    votes: tuple[int, ...]
    seen: tuple[int, int, int] = (0, 0, 0)  # shape, word before, word after


def _hashed(word: str, size: int) -> int:
    """0 for no word, else a number from 1."""
    return 1 + zlib.crc32(word.lower().encode()) % (size - 1) if word else 0


def _seen(text: str, start: int, end: int) -> tuple[int, int, int]:
    """How a span is made (runs of digits, letters and each other sign) and the words beside it."""
    made = re.sub(r"[0-9]+", "9", re.sub(r"[A-Za-z]+", "a", text[start:end]))
    before, after = _WORDS.findall(text[max(0, start - 32) : start]), _WORDS.findall(text[end : end + 32])
    return _hashed(made, SHAPES), _hashed(before[-1] if before else "", NEARBY), _hashed(after[0] if after else "", NEARBY)


def _votes(text: str, start: int, end: int, kind: int, strict: bool, failed: bool) -> tuple[int, ...]:
    span = text[start:end]
    digits = _NOT_DIGIT.sub("", span)
    if kind == 0:
        names = re.split(r"[. \])\[(@]+", span.rstrip("])").lower())
        listed = YES if names[-1] in SUFFIXES and (strict or not FUNCTION_WORDS & {names[0], names[2]}) else NO
    elif kind == 1:
        listed = ABSTAIN if ":" in span else NO if span.split(".")[0].lstrip("0") in ("", "127", "255") else YES
    elif kind == 2:
        listed = YES if digits[0] in "3456" else NO
    else:
        listed = YES if span[0] != "+" or any(digits[:k] in DIAL for k in (1, 2)) else NO
    before = text[max(0, start - 32) : start].lower()
    context = NO if any(w in before for w in FAR_FROM) else YES if any(w in before for w in NEAR[KINDS[kind]]) else ABSTAIN
    left, right = text[start - 1 : start], text[end : end + 1]
    edges = NO if left.isalnum() or right.isalnum() else YES
    variety = ABSTAIN if kind == 0 or not digits else NO if len(set(digits)) < 3 else YES
    return (NO if failed else YES if strict else ABSTAIN, listed, context, edges, variety)


def candidates(text: str) -> list[Candidate]:
    """Every candidate of a text.  Strict ones are the base spans; a strict-form match that fails
    its check is a candidate whose first labeler votes no, and never a span."""
    found: list[tuple[int, int, int, bool, bool]] = []
    if "@" in text:
        found += [(a, b, 0, True, False) for a, b in emails(text)]
    if "dot" in text:
        found += [(*m.span(), 0, False, False) for m in _SPELLED.finditer(text)]
    if _DIGIT.search(text):
        for m in _IP.finditer(text):
            good = all(len(p := x.lstrip("0")) <= 3 and int(p or 0) <= 255 for x in m.group().split("."))
            found.append((*m.span(), 1, good, not good))
        for m in _CARD.finditer(text):
            if m.end() - m.start() >= 12:
                digits = _NOT_DIGIT.sub("", m.group())
                if 12 <= len(digits) <= 19:
                    good = luhn(digits)
                    found.append((*m.span(), 2, good, not good))
        if "+" in text:
            for m in _PHONE.finditer(text):
                good = 9 <= len(_NOT_DIGIT.sub("", m.group())) <= 15
                found.append((*m.span(), 3, good, not good))
        found += [(*m.span(), 3, False, False) for m in _BRACKET_PHONE.finditer(text)]
        if "." in text:
            found += [(*m.span(), 2, False, False) for m in _DOTTED_CARD.finditer(text) if luhn(m.group().replace(".", ""))]
        if ":" in text:
            found += [(*m.span(), 1, False, False) for m in _LONG_IP.finditer(text)]
    return [Candidate(a, b, k, s, _votes(text, a, b, k, s, f), _seen(text, a, b)) for a, b, k, s, f in sorted(found)]


@dataclass(frozen=True)
class Model:
    """``real``: prior shares of real candidates among strict forms and among variants; ``table``: labeler x class (not real, real) x vote (no, yes);
    ``weights``: of the span classifier over :func:`design`."""

    real: tuple[float, float]
    table: np.ndarray
    weights: np.ndarray

    def probability(self, c: Candidate) -> float:
        """That a candidate is personal data."""
        return float(1 / (1 + np.exp(-(design(np.array([c.kind]), np.array([c.votes]), np.array([c.seen]))[0] @ self.weights))))

    def keeps(self, c: Candidate) -> bool:
        return self.probability(c) >= LEAST


def design(kinds: np.ndarray, votes: np.ndarray, seen: np.ndarray) -> np.ndarray:
    """Classifier inputs: a constant, whether it is a variant, each kind, for each labeler a yes and
    a no, and one for each shape and each word before and after."""
    own = [seen[:, j] == v for j, n in enumerate((SHAPES, NEARBY, NEARBY)) for v in range(1, n)]
    return np.column_stack([np.ones(len(kinds)), votes[:, 0] == ABSTAIN, *(kinds == k for k in range(len(KINDS))), votes == YES, votes == NO, *own]).astype(float)


def _posterior(real: tuple[float, float], table: np.ndarray, votes: np.ndarray) -> np.ndarray:
    score = []
    prior = np.array(real)[(votes[:, 0] == ABSTAIN).astype(int)]
    for k, p in ((0, 1 - prior), (1, prior)):
        s = np.log(p)
        for v in (NO, YES):
            s += (votes == v) @ np.log(table[:, k, v])
        score.append(s)
    return 1 / (1 + np.exp(np.clip(score[0] - score[1], -700, 700)))


#: Where estimation starts: shares of real candidates among strict forms and variants, and how
#: labelers vote, for each class (not real, real) no and yes.
START_REAL = (0.7, 0.5)
START = np.tile(np.array([[0.7, 0.3], [0.15, 0.85]]), (len(LABELERS), 1, 1))


def reliabilities(votes: np.ndarray, counts: np.ndarray, rounds: int = 50) -> tuple[tuple[float, float], np.ndarray]:
    """(shares of real candidates, labeler x class x vote) by expectation-maximisation.

    Pseudo-counts are 5 % of the candidates and one at least, spread as the start says; they
    bound every reliability away from certainty."""
    total = float(counts.sum())
    table, real = START, START_REAL
    variant = votes[:, 0] == ABSTAIN
    for _ in range(rounds if total else 0):
        p = _posterior(real, table, votes)
        more = max(1.0, 0.05 * total)
        new = np.empty_like(table)
        for k, share in ((0, counts * (1 - p)), (1, counts * p)):
            for v in (NO, YES):
                new[:, k, v] = (votes == v).T @ share + more * START[:, k, v]
            new[:, k] /= new[:, k].sum(axis=1, keepdims=True)
        mine = [(counts[own], p[own]) for own in (~variant, variant)]
        table, real = new, tuple(float((n @ q + more * start) / (n.sum() + more)) for (n, q), start in zip(mine, START_REAL, strict=True))
    return real, table


def fit(kinds: np.ndarray, votes: np.ndarray, seen: np.ndarray, counts: np.ndarray) -> Model:
    """Reliabilities over vote patterns, then the classifier over whole patterns by Newton steps."""
    votes, seen = votes.reshape(-1, len(LABELERS)), seen.reshape(-1, 3)
    total = float(counts.sum())
    known, place = np.unique(votes, axis=0, return_inverse=True)
    real, table = reliabilities(known.reshape(-1, len(LABELERS)), np.bincount(place.ravel(), counts, minlength=len(known)))
    # every possible vote pattern trains a little by its posterior, so that unseen ones are decided too
    grid = np.stack(np.meshgrid(*[[0, 1, 2]] * len(LABELERS), indexing="ij"), -1).reshape(-1, len(LABELERS))
    all_kinds = np.concatenate([kinds, *(np.full(len(grid), k) for k in range(len(KINDS)))])
    all_votes = np.concatenate([votes, *[grid] * len(KINDS)])
    all_seen = np.concatenate([seen, np.zeros((len(grid) * len(KINDS), 3), np.int64)])
    mass = np.concatenate([counts / max(total, 1.0), np.full(len(grid) * len(KINDS), 1 / (len(grid) * len(KINDS)))])
    x, y = design(all_kinds, all_votes, all_seen), _posterior(real, table, all_votes)
    w = np.zeros(x.shape[1])
    # what is seen of a span may move a verdict, not make it: it has to earn its weight
    hold = np.full(x.shape[1], 1e-4)
    hold[x.shape[1] - (SHAPES - 1) - 2 * (NEARBY - 1) :] = 1e-2
    for _ in range(25):
        q = 1 / (1 + np.exp(-np.clip(x @ w, -35, 35)))
        h = (x * (mass * q * (1 - q))[:, None]).T @ x + np.diag(hold)
        w = w + np.linalg.solve(h, x.T @ (mass * (y - q)) - hold * w)
    return Model(real, table, w)


def pattern_counts(df: DataFrame, text_col: str) -> DataFrame:
    """(kind, code, seen, n): how often each pattern of votes and of what is seen occurs over all texts."""

    def run(batches):
        counts: dict[tuple[int, int, int], int] = {}
        for b in batches:
            for t in b.column(0):
                for c in candidates(t.as_py() or ""):
                    key = (c.kind, int("".join(map(str, c.votes)), 3), (c.seen[0] * NEARBY + c.seen[1]) * NEARBY + c.seen[2])
                    counts[key] = counts.get(key, 0) + 1
        keys = sorted(counts)
        yield pa.record_batch([*(pa.array([k[j] for k in keys], pa.int32()) for j in range(3)), pa.array([counts[k] for k in keys], pa.int64())], names=["kind", "code", "seen", "n"])

    return df.select(text_col).mapInArrow(run, "kind int, code int, seen int, n bigint").groupBy("kind", "code", "seen").sum("n")


def fit_corpus(df: DataFrame, text_col: str) -> Model:
    # of 4 * 3**5 * SHAPES * NEARBY**2 possible rows some thousands occur
    rows = np.array(sorted(tuple(r) for r in pattern_counts(df, text_col).collect()), np.int64).reshape(-1, 4)
    votes = np.stack([rows[:, 1] // 3**k % 3 for k in range(len(LABELERS))][::-1], axis=1)
    seen = np.stack([rows[:, 2] // NEARBY**2, rows[:, 2] // NEARBY % NEARBY, rows[:, 2] % NEARBY], axis=1)
    return fit(rows[:, 0], votes, seen, rows[:, 3].astype(float))


def _free(variants: list[Candidate], base: list[Candidate]) -> list[bool]:
    """Which variants overlap no base span; both are in order of their starts."""
    ends = list(accumulate((b.end for b in base), max))
    starts = [b.start for b in base]
    # of the base spans that begin before a variant ends, none may reach beyond its start
    return [not (k := bisect_left(starts, c.end)) or ends[k - 1] <= c.start for c in variants]


def spans(text: str, model: Model) -> tuple[list[Candidate], list[Candidate]]:
    """Base spans, and all spans, of a text in order."""
    found = candidates(text)
    base = [c for c in found if c.strict]
    variants = [c for c in found if not c.strict and c.votes[0] != NO]
    more = [c for c, free in zip(variants, _free(variants, base), strict=True) if free and model.keeps(c)]
    return base, sorted(base + more, key=lambda c: (c.start, c.kind, c.end))


def joined(found: list[Candidate]) -> str:
    return ",".join(f"{KINDS[c.kind]}:{c.start}:{c.end}" for c in sorted(found, key=lambda c: (c.start, c.kind)))


def find(df: DataFrame, id_col: str, text_col: str, model: Model) -> DataFrame:
    """(id, n_email, n_ip, n_card, n_phone, base_sha256, spans); the counts are of base spans."""

    def run(b):
        counts, digests, all_spans = [], [], []
        for t in b.column(1):
            base, every = spans(t.as_py() or "", model)
            counts.append([sum(c.kind == k for c in base) for k in range(len(KINDS))])
            digests.append(hashlib.sha256(joined(base).encode()).hexdigest())
            all_spans.append(joined(every))
        n = np.array(counts, np.int64).reshape(-1, len(KINDS))
        return pa.record_batch([b.column(0), *(pa.array(n[:, k]) for k in range(len(KINDS))), pa.array(digests, pa.string()), pa.array(all_spans, pa.string())], names=[id_col, *(f"n_{k}" for k in KINDS), "base_sha256", "spans"])

    return arrow_map(df.select(id_col, text_col), run, f"`{id_col}` {kind_of(df, id_col)}, {', '.join(f'n_{k} bigint' for k in KINDS)}, base_sha256 string, spans string")


def redact(text: str | None, model: Model) -> str | None:
    """The text with every span replaced by ``<KIND>``; overlapping spans become one, named by the first."""
    if not text:
        return text
    _, every = spans(text, model)
    if not every:
        return text
    out, at = [], 0
    for c in every:
        if c.start >= at:
            out += [text[at : c.start], f"<{KINDS[c.kind].upper()}>"]
        at = max(at, c.end)
    return "".join([*out, text[at:]])
