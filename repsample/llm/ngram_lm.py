r"""Interpolated modified Kneser-Ney language model, counted in Spark.

There are two ways to the same probabilities.  ``fit`` and ``score`` keep the whole model as
memory-mapped arrays, for texts that come later.  ``fit_and_score`` scores the texts that it also
learns from, and keeps arrays of pairs and single words only.

``fit_and_score`` sends every token with the words before it to the bucket of the two words that
precede it.  All that orders of three words or more say about a token lies in that bucket: its
n-grams, their contexts and the different words before them.  So a bucket counts and scores them
in memory and no longer n-gram is ever stored; a context that stands in one row is not sorted.  The texts are read for the words that are frequent
(between tasks these are small numbers, by rank; other words are listed in each blob), and then
twice, in ``JOIN_PASSES`` passes each by the class of the preceding word: first for the counts of
counts, pairs and words, then, with the discounts known, for scores.  Scores go back as one sum for each text of a blob.
Rows are told apart by id and text hash, so a table may be read in another order each time.

In ``fit``, counting goes in ``PASSES`` passes over the texts.  A pass takes the n-grams whose last context
word (the last but one) is of its class: what is said of an n-gram, of its suffixes of two words
or more and of their contexts all comes from n-grams of one class, so the passes are independent
and only single words are added up over them.  In a pass every task turns its training texts into
hashed n-grams, adds up equal ones and sends them packed (a few rows for each bucket, numbers in
arrays) to the bucket of their hash.  A bucket adds up what it gets, writes its n-grams as sorted
hash arrays into the shared folder, and sends to the next lower order what its n-grams say about
their suffixes (how many different words come before) and their contexts (how often, and how many
followers were seen once, twice, more often).  A frequent word or n-gram is one entry a task, so
no key is hot; nothing is pruned.  A pass's shuffle files go before the next one begins.

Arrays: an n-gram's hash is its slot (leading bits, two to four n-grams each) and a 24-bit rest
(40 bits for single words), sorted by both; counts take two bits, with larger ones listed by place; a context with one
follower that was seen once takes no room.  Between tasks the words of n-grams are numbers in a
list of the blob's own different words, where that is shorter.

Scoring by arrays: every worker maps the arrays of all orders into memory and looks up the n-grams of a
slice of texts by binary search inside their slots.  Pages are read as they are needed and shared
by the workers of a machine; where the shared folder is no local path, a worker maps a copy that
has no name and so goes with the worker.

Probability of a word after a context u, at each order: ``max(c - D(c), 0) / T(u)`` plus
``(D1 N1(u) + D2 N2(u) + D3 N3+(u)) / T(u)`` times that at the next lower order; c counts
occurrences at the highest order and different preceding words below it; below single words
stands the uniform ``1 / (V + 1)``, one part for all unknown words.  Discounts come from the
counts of counts, by the usual estimate.

Tokens are words with A-Z lower-cased, and one end mark after each text; a text starts from a
start mark.  Null and empty texts are one end mark.  Repeated rows count as often as they occur.
Without training texts every token is unknown.  An empty table gives an empty result.  Words and
n-grams are 64-bit hashes while they are counted: among V words two meet by chance with
probability V * V / 2**65.  In the arrays an n-gram that was not seen is taken for another one
with probability 2**-22 at most.
"""

from __future__ import annotations

import mmap
import os
import struct
import tempfile
import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from repsample.llm.shared import arrow_map, kind_of, new_path, written
from repsample.llm.words import SEPARATOR, Texts, mix, pair_hash, slices, word_hashes

ORDER = 5
PASSES = 16
JOIN_PASSES = 2
JOIN_BYTES = 4 << 20  # of text for each bucket of fit_and_score
JOIN_HELD = 1_500_000  # tokens that a task of fit_and_score holds before it sends them
COMMON = 1 << 19  # words that have a number of their own between tasks of fit_and_score
BUCKET_BYTES = 16 << 20  # of text for each bucket of a pass, divided by the order
HELD = 4_000_000  # numbers that a task holds before it sends them, divided by the order
COUNT_SLICE = 1 << 18  # bytes of text at once: what is worked on stays in the processor cache
SCORE_SLICE = 4 << 20
MAPS = 30_000  # files that a worker keeps mapped; systems allow a process about 65,000
START, END = (mix(np.uint64([x]))[0] for x in (0xB05, 0xE05))
#: What is known of an n-gram: words seen before it, occurrences, and of what follows it all, and the followers seen once, twice, more often.
FIELDS = ("before", "seen", "total", "ones", "twos", "more")
#: Bits and least value of each fact that an array holds: of n-grams, of contexts (followers seen once, twice, more often, and what is left of their total), of words.
COUNTS = ((2, 1),)
FOLLOWERS = ((4, 0), (2, 0), (2, 0), (2, 0))
WORDS = ((4, 0),) * len(FIELDS)


def tokens(texts: Texts) -> tuple[np.ndarray, np.ndarray]:
    """Hash and text index of every token, end marks among them."""
    words, doc = word_hashes(texts)
    out = np.full(len(words) + len(texts), END, np.uint64)
    of = np.empty(len(out), np.int64)
    of[np.arange(len(words)) + doc] = doc
    out[np.arange(len(words)) + doc] = words
    of[np.cumsum(np.bincount(doc, minlength=len(texts))) + np.arange(len(texts))] = np.arange(len(texts))
    return out, of


def contexts(token: np.ndarray, doc: np.ndarray, order: int, at: np.ndarray | None = None) -> np.ndarray:
    """A column for each of the order - 1 tokens before a token and the token itself, for all tokens or those at some places."""
    at = np.arange(len(token)) if at is None else at
    columns = [token[at]]
    for back in range(1, order):
        there = np.maximum(at - back, 0)
        columns.insert(0, np.where((at >= back) & (doc[there] == doc[at]), token[there], START))
    return np.stack(columns, axis=1)


def class_of(word: np.ndarray, classes: int = PASSES) -> np.ndarray:
    """The pass of the n-grams that have this word before their last."""
    return (word % np.uint64(classes)).astype(np.int64)


def previous(token: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """The word before each token."""
    out = np.empty_like(token)
    out[:1] = START
    out[1:] = np.where(doc[1:] == doc[:-1], token[:-1], START)
    return out


def keys(grams: np.ndarray) -> np.ndarray:
    """One hash for each row of words."""
    key = grams[:, 0]
    for k in range(1, grams.shape[1]):
        key = pair_hash(key, grams[:, k])
    return key


def bucket_of(key: np.ndarray, buckets: int) -> np.ndarray:
    """Ranges of the hash: floor(key * buckets / 2**64), so sorted keys stay in bucket order."""
    n, low = np.uint64(buckets), np.uint64(0xFFFFFFFF)
    return (((key >> np.uint64(32)) * n + (((key & low) * n) >> np.uint64(32))) >> np.uint64(32)).astype(np.int64)


def ranked(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The order that sorts the keys, and the sorted keys: places sort along in the low bits, and
    the few keys that differ only there are put right afterwards."""
    bits = np.uint64(max(len(key) - 1, 1).bit_length())
    both = ((key >> bits) << bits) | np.arange(len(key), dtype=np.uint64)
    both.sort()
    order = (both & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)
    key = key[order]
    if (key[1:] < key[:-1]).any():
        again = np.argsort(key, kind="stable")
        order, key = order[again], key[again]
    return order, key


def runs_of(key: np.ndarray) -> np.ndarray:
    """Where runs of equal keys begin."""
    return np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)


def pack(arrays: list[np.ndarray]) -> bytes:
    """Non-negative whole numbers in the fewest bytes that hold the largest."""
    out = []
    for a in arrays:
        top = int(a.max()) if len(a) else 0
        kind = next(k for k in (1, 2, 3, 4, 8) if top < 1 << (8 * k))
        out.append(struct.pack("<BQ", kind, len(a)))
        if kind == 3:
            out += [(a & a.dtype.type(0xFFFF)).astype("<u2").tobytes(), (a >> a.dtype.type(16)).astype("<u1").tobytes()]
        else:
            out.append(np.ascontiguousarray(a, f"<u{kind}").tobytes())
    return b"".join(out)


def unpack(blob: bytes | memoryview) -> list[np.ndarray]:
    out, at = [], 0
    while at < len(blob):
        kind, n = struct.unpack_from("<BQ", blob, at)
        at += 9
        if kind == 3:
            out.append(np.frombuffer(blob, "<u2", n, at) | (np.frombuffer(blob, "<u1", n, at + 2 * n).astype("<u4") << np.uint32(16)))
        else:
            out.append(np.frombuffer(blob, f"<u{kind}", n, at))
        at += kind * n
    return out


def summed(grams: np.ndarray, facts: list[np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """Equal rows of words added up: sorted keys, words, facts (how often they occur, if none are given)."""
    order, key = ranked(keys(grams))  # equal keys are equal rows
    begin = runs_of(key)
    if facts is None:
        added = [np.diff(np.append(begin, len(key)))]
    else:
        added = [np.add.reduceat(f[order], begin, dtype=np.int64) if len(begin) else np.zeros(0, np.int64) for f in facts]
    return key[begin], grams[order[begin]], added


def packed_rows(key: np.ndarray, grams: np.ndarray, facts: list[np.ndarray], buckets: int):
    """Record batches (bucket, blob) of rows that are sorted by key.  A blob begins with its
    different words, and its rows hold their numbers; where that is longer, the list is empty
    and rows hold words."""
    cuts = np.searchsorted(bucket_of(key, buckets), np.arange(buckets + 1))
    rows: tuple[list[int], list[bytes]] = ([], [])
    for k in np.flatnonzero(np.diff(cuts)):
        part = slice(cuts[k], cuts[k + 1])
        g, listed = grams[part], np.zeros(0, np.uint64)
        if g.shape[1] > 1:
            number, word = pd.factorize(g.ravel())
            if 8 * len(word) + 3 * len(number) < 8 * len(number):
                g, listed = number.reshape(g.shape), word
        rows[0].append(int(k))
        rows[1].append(pack([listed, *(g[:, j] for j in range(g.shape[1])), *(f[part] for f in facts)]))
    for at in range(0, len(rows[0]), 64):
        yield pa.record_batch([pa.array(rows[0][at : at + 64], pa.int32()), pa.array(rows[1][at : at + 64], pa.binary())], names=["bucket", "blob"])


def unpacked(blob: bytes, n: int) -> tuple[np.ndarray, list[np.ndarray]]:
    listed, *rest = unpack(blob)
    words = rest[:n] if not len(listed) else [listed[x] for x in rest[:n]]
    return np.stack(words, axis=1).astype(np.uint64), rest[n:]


def _store(uri: str, blob: bytes) -> None:
    """A whole file under its name at once, so that a task that runs twice does no harm."""
    where, path = fs.FileSystem.from_uri(uri)
    where.create_dir(os.path.dirname(path), recursive=True)
    draft = f"{path}.{uuid.uuid4().hex}"
    with where.open_output_stream(draft) as out:
        out.write(blob)
    where.move(draft, path)


def _mapped(uri: str) -> memoryview | None:
    """A file in memory, without an open file behind it: a model has thousands of files."""
    where, path = fs.FileSystem.from_uri(uri)
    if where.get_file_info(path).type == fs.FileType.NotFound:
        return None
    if isinstance(where, fs.LocalFileSystem):
        with open(path, "rb") as f:
            return memoryview(mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ, trackfd=False))
    with tempfile.TemporaryFile() as f, where.open_input_stream(path) as source:
        while chunk := source.read(1 << 20):
            f.write(chunk)
        f.flush()
        return memoryview(mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ, trackfd=False))


def squeezed(arrays: list[np.ndarray]) -> bytes:
    """Non-negative whole numbers, the low bytes of an array together, then the next ones, compressed."""
    heads, body = [], []
    for a in arrays:
        kind = -(-int(a.max()).bit_length() // 8) if len(a) else 0
        heads.append(struct.pack("<BQ", kind, len(a)))
        body += [(a >> a.dtype.type(8 * k) if k else a).astype(np.uint8).tobytes() for k in range(kind)]
    return struct.pack("<B", len(arrays)) + b"".join(heads) + pa.compress(b"".join(body), "zstd", asbytes=True)


def unsqueezed(blob: bytes) -> list[np.ndarray]:
    heads = [struct.unpack_from("<BQ", blob, 1 + 9 * k) for k in range(blob[0])]
    body = np.frombuffer(pa.decompress(memoryview(blob)[1 + 9 * len(heads) :], sum(kind * n for kind, n in heads), "zstd"), np.uint8)
    out, at = [], 0
    for kind, n in heads:
        octets = np.zeros((n, 8 if kind > 4 else 4), np.uint8)
        for k in range(kind):
            octets[:, k] = body[at : at + n]
            at += n
        out.append(octets.view("<u8" if kind > 4 else "<u4").ravel())
    return out


class Coder:
    """Words as numbers: frequent words by their rank in the model's list, the others by their place
    in a list of the blob's own.  Nothing depends on which words are in the model's list but size."""

    now: tuple[str, Coder] | None = None

    def __init__(self, common: np.ndarray) -> None:
        self.common = common
        self.order = np.argsort(common)
        self.sorted = common[self.order]
        # a place for each hash of leading bits, the most frequent word's where several meet
        self.shift = np.uint64(64 - min(21, max(4, len(common).bit_length() + 2)))
        self.table = np.zeros(1 << int(64 - self.shift), np.int32)
        self.table[(common[::-1] >> self.shift).astype(np.int64)] = np.arange(len(common), dtype=np.int32)[::-1]

    @classmethod
    def of(cls, uri: str) -> Coder:
        if not cls.now or cls.now[0] != uri:
            cls.now = (uri, cls(np.frombuffer(_mapped(f"{uri}/common"), np.uint64, offset=8)))
        return cls.now[1]

    def ranks(self, words: np.ndarray) -> np.ndarray:
        """Numbers of words, -1 for those that are not in the list."""
        if not len(self.common):
            return np.full(len(words), -1)
        at = np.minimum(np.searchsorted(self.sorted, words), len(self.sorted) - 1)
        return np.where(self.sorted[at] == words, self.order[at], -1)

    def numbers(self, token: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The number of each token, and the rare words that the numbers beyond the list stand for."""
        if len(self.common):
            number = self.table[(token >> self.shift).astype(np.int64)]
            left = np.flatnonzero(self.common[number] != token)
        else:
            number, left = np.zeros(len(token), np.int32), np.arange(len(token))
        inverse, words = pd.factorize(token[left])
        ranks = self.ranks(words)
        rare = np.flatnonzero(ranks < 0)
        ranks[rare] = len(self.common) + np.arange(len(rare))
        number[left] = ranks[inverse]
        return number, words[rare]

    def coded(self, rare: np.ndarray, grams: np.ndarray, facts: list[np.ndarray]) -> bytes:
        """A column of numbers for each row of grams, and further numbers; those of rare words are overwritten."""
        grams = np.ascontiguousarray(grams)
        flat = grams.reshape(-1)
        over = np.flatnonzero(flat >= len(self.common))
        inverse, listed = pd.factorize(flat[over])
        flat[over] = len(self.common) + inverse
        return squeezed([rare[listed - len(self.common)], *grams, *facts])

    def pack(self, words: np.ndarray, ranks: np.ndarray, columns: list[np.ndarray], facts: list[np.ndarray]) -> bytes:
        """As coded, of columns of places in an array of words with ranks."""
        number = np.where((ranks < 0) | (ranks >= len(self.common)), len(self.common) + np.arange(len(words)), ranks)
        return self.coded(words, np.stack([number[c] for c in columns]), facts)

    def joined(self, blobs: list[bytes], n: int) -> tuple[list[np.ndarray], np.ndarray, list[list[np.ndarray]]]:
        """The columns of numbers of several blobs, the words that the numbers stand for, and each blob's facts."""
        parts = [unsqueezed(x) for x in blobs]
        columns, at = [np.empty(sum(len(x[1]) for x in parts), np.uint32) for _ in range(n)], 0
        begin = len(self.common)
        for x in parts:
            for k in range(n):
                np.add(x[k + 1], np.where(x[k + 1] >= len(self.common), np.uint32(begin - len(self.common)), np.uint32(0)), out=columns[k][at : at + len(x[1])])
            at, begin = at + len(x[1]), begin + len(x[0])
        inverse, words = pd.factorize(np.concatenate([x[0].astype(np.uint64) for x in parts]))
        for c in columns:
            over = np.flatnonzero(c >= len(self.common))
            c[over] = len(self.common) + inverse[c[over] - len(self.common)]
        return columns, np.concatenate([self.common, words]), [x[n + 1 :] for x in parts]

    def unpack(self, blob: bytes, n: int) -> tuple[np.ndarray, list[np.ndarray]]:
        rare, *arrays = unsqueezed(blob)
        words = np.concatenate([self.common, rare.astype(np.uint64)]) if len(rare) else self.common
        grams = np.empty((len(arrays[0]), n), np.uint64, order="F")
        for k in range(n):
            grams[:, k] = words[arrays[k]]
        return grams, arrays[n:]


BLOCK = 5  # slots share a start in blocks of 2**5
REST, WORD_REST = 24, 40  # single words are few, and base scores need each of them


def _rest(kinds: tuple[tuple[int, int], ...]) -> int:
    return WORD_REST if kinds == WORDS else REST


def _place(key: np.ndarray, buckets: int, bits: int, rest: int) -> tuple[np.ndarray, np.ndarray]:
    """Slot and rest of keys: the leading bits of where a key lies in its bucket's range."""
    with np.errstate(over="ignore"):
        inside = key * np.uint64(buckets)
    head = (inside >> np.uint64(64 - rest - bits)).astype(np.int64)
    return head >> rest, head & ((1 << rest) - 1)


def _coded(values: np.ndarray, bits: int) -> list[np.ndarray]:
    """Values in a few bits each; the largest code sends to a list of places and values."""
    top, per = (1 << bits) - 1, 8 // bits
    code = np.zeros(-(-len(values) // per) * per, np.uint8)
    code[: len(values)] = np.minimum(values, top)
    joined = np.bitwise_or.reduce(code.reshape(-1, per) << (bits * np.arange(per, dtype=np.uint8)), axis=1, dtype=np.uint8)
    over = np.flatnonzero(values >= top)
    return [joined, over, values[over]]


def _decoded(at: np.ndarray, bits: int, joined: np.ndarray, places: np.ndarray, values: np.ndarray) -> np.ndarray:
    top, per = (1 << bits) - 1, 8 // bits
    out = ((joined[at // per] >> (bits * (at % per)).astype(np.uint8)) & np.uint8(top)).astype(np.int64)
    over = np.flatnonzero(out == top)
    if len(over):
        out[over] = values[np.searchsorted(places, at[over].astype(places.dtype))]
    return out


def hash_array(key: np.ndarray, facts: list[np.ndarray], kinds: tuple[tuple[int, int], ...], buckets: int) -> bytes:
    """Distinct sorted keys of one bucket and their facts as a sorted hash array."""
    bits = min(63 - _rest(kinds), (len(key) // 4).bit_length())
    slot, rest = _place(key, buckets, bits, _rest(kinds))
    starts = np.searchsorted(slot, np.arange((1 << bits) + 1))
    blocks = starts[:: 1 << BLOCK]
    steps = int(np.diff(starts).max(initial=0)).bit_length()
    coded = [a for f, (width, least) in zip(facts, kinds, strict=True) for a in _coded(f - least, width)]
    return struct.pack("<QQQ", bits, len(key), steps) + pack([blocks, starts - blocks[np.arange(len(starts)) >> BLOCK], rest >> 8, rest & 255, *coded])


class HashArray:
    """A mapped sorted hash array."""

    def __init__(self, blob: memoryview, kinds: tuple[tuple[int, int], ...], buckets: int) -> None:
        self.bits, self.n, self.steps = struct.unpack_from("<QQQ", blob, 0)
        self.blocks, self.offsets, self.high, self.low, *self.facts = unpack(blob[24:])
        self.kinds, self.buckets = kinds, buckets

    def start(self, slot: np.ndarray) -> np.ndarray:
        return self.blocks[slot >> BLOCK].astype(np.int64) + self.offsets[slot]

    def find(self, key: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
        """Which keys are there, and the facts of those that are."""
        slot, rest = _place(key, self.buckets, self.bits, _rest(self.kinds))
        at = lambda k: (self.high[k].astype(np.int64) << 8) | self.low[k]
        low, end, last = self.start(slot), self.start(slot + 1), self.n - 1
        high = end
        for _ in range(self.steps):
            middle = (low + high) >> 1
            right = (low < high) & (at(np.minimum(middle, last)) < rest)
            low, high = np.where(right, middle + 1, low), np.where(right, high, middle)
        hit = (low < end) & (at(np.minimum(low, last)) == rest)
        place = low[hit]
        return hit, [_decoded(place, width, *self.facts[3 * k : 3 * k + 3]) + least for k, (width, least) in enumerate(self.kinds)]


@dataclass(frozen=True)
class Model:
    uri: str
    order: int
    buckets: int
    words: int  # V
    tokens: int  # N
    discounts: tuple[tuple[float, float, float], ...]  # for each order from 1
    bigram_kinds: int  # different bigrams: the total of single words' continuations
    word_kinds: tuple[int, int, int]  # words with one, two, more continuations
    classes: int = PASSES


def discounts(kinds: list[int]) -> tuple[float, float, float]:
    """From how many n-grams have the counts 1, 2, 3 and 4; where one is missing, half of the count."""
    a, b, c, d = kinds
    y = a / (a + 2 * b) if a else 0.5
    raw = (1 - 2 * y * b / a if a else 0.5, 2 - 3 * y * c / b if b else 1.0, 3 - 4 * y * d / c if c else 1.5)
    return tuple(min(max(x, 0.05 * (k + 1)), 0.95 * (k + 1)) for k, x in enumerate(raw))


def followers(total: np.ndarray, ones: np.ndarray, twos: np.ndarray, more: np.ndarray) -> list[np.ndarray]:
    """The facts of a context as its array holds them."""
    return [ones, twos, more, total - ones - 2 * twos - 3 * more]


def _by_bucket(batches):
    """(bucket, blobs) of batches that are sorted by bucket."""
    now, held = None, []
    for b in batches:
        for bucket, blob in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            if bucket != now and held:
                yield now, held
                held = []
            now = bucket
            held.append(blob)
    if held:
        yield now, held


def reducer(n: int, own: int, order: int, uri: str, buckets: int, read: Callable[[bytes, int], tuple[np.ndarray, list[np.ndarray]]] = unpacked):
    """At order n: add up, write the arrays, and pass on what order n - 1 needs."""
    top = n == order

    def run(batches):
        for bucket, blobs in _by_bucket(batches):
            for x in blobs:  # counts of counts on their way down
                if x[:1] == b"\xff":
                    yield pa.record_batch([pa.array([bucket], pa.int32()), pa.array([x], pa.binary())], names=["bucket", "blob"])
            parts = [read(x, n) for x in blobs if x[:1] != b"\xff"]
            blobs.clear()
            if not parts:
                continue
            grams = np.concatenate([g for g, _ in parts])
            facts = [np.concatenate([f[k] for _, f in parts]) for k in range(len(parts[0][1]))]
            parts.clear()
            key, grams, facts = summed(grams, facts)
            told = dict(zip(("seen",) if top else FIELDS, facts, strict=True))
            here = told["seen"] if top else told["before"]
            real = np.flatnonzero(here > 0)
            c, seen = here[real], told["seen"][real]
            if n == 1:
                _store(f"{uri}/words-{bucket}", hash_array(key, [told[k] for k in FIELDS], WORDS, buckets))
            else:
                if len(real):
                    _store(f"{uri}/{n}-{own}-{bucket}", hash_array(key[real], [c], COUNTS, buckets))
                if not top:
                    # one follower seen once says nothing that its n-gram does not say; a context of start marks only is no n-gram
                    wide = np.flatnonzero((told["total"] > 1) | ((told["total"] == 1) & (grams[:, -1] == START)))
                    if len(wide):
                        _store(f"{uri}/context-{n}-{own}-{bucket}", hash_array(key[wide], followers(*(told[k][wide] for k in FIELDS[2:])), FOLLOWERS, buckets))
            counts = [n, len(real), int((told["seen"] > 0).sum()), int(seen.sum()), *(int((c == k).sum()) for k in (1, 2, 3, 4))]
            yield pa.record_batch([pa.array([bucket], pa.int32()), pa.array([b"\xff" + np.array(counts, np.int64).tobytes()], pa.binary())], names=["bucket", "blob"])
            if n == 1:
                continue
            # as suffixes and as contexts, added up at once: most shorter grams repeat
            m = len(real)
            rest = grams[real]
            none, one = np.zeros(m, np.int8), np.ones(m, np.int8)
            facts = [(one, none), (seen, none), (none, c), (none, c == 1), (none, c == 2), (none, c > 2)]
            yield from packed_rows(*summed(np.concatenate([rest[:, 1:], rest[:, :-1]]), [np.concatenate(x) for x in facts]), buckets)

    return run


BLOBS = "bucket int, blob binary"


def by_bucket(rows: DataFrame, buckets: int) -> DataFrame:
    return rows.repartition(buckets, "bucket").sortWithinPartitions("bucket")


def counted(words: DataFrame, order: int, uri: str, buckets: int, classes: int = PASSES) -> Model:
    """Single words added up over all passes, and the model."""
    told = written(by_bucket(words, buckets).mapInArrow(reducer(1, 0, order, uri, buckets), BLOBS), "language-model-counts")
    names = ("n", "kinds", "seen_kinds", "seen", "one", "two", "three", "four")

    def unpack_counts(batches):
        for b in batches:
            rows = np.array([np.frombuffer(x[1:], np.int64) for x in b.column(1).to_pylist()], np.int64).reshape(-1, len(names))
            yield pa.record_batch([pa.array(rows[:, k]) for k in range(len(names))], names=list(names))

    # a row for each order
    stats = {r["n"]: r for r in told.mapInArrow(unpack_counts, ", ".join(f"{x} bigint" for x in names)).groupBy("n").agg(*(F.sum(x).alias(x) for x in names[1:])).collect()}
    counts = [[stats[n][x] if n in stats else 0 for x in names[4:]] for n in range(1, order + 1)]
    of = lambda n, x: stats[n][x] if n in stats else 0
    kinds = (counts[0][0], counts[0][1], of(1, "kinds") - counts[0][0] - counts[0][1])
    return Model(uri, order, buckets, of(1, "seen_kinds"), of(1, "seen"), tuple(discounts(c) for c in counts), of(2, "kinds"), kinds, classes)


def fit(df: DataFrame, text_col: str, order: int = ORDER) -> Model:
    """The model of all texts of df, of order 2 or more."""
    uri = new_path(df.sparkSession, "language-model")
    size = df.select(F.sum(F.octet_length(text_col))).first()[0] or 0
    buckets = max(1, -(-size * order // (BUCKET_BYTES * PASSES)))
    texts = df.select(text_col)

    def count(own: int):
        def run(batches):
            held, n = [], 0

            def flush():
                grams = np.concatenate(held)
                held.clear()
                return packed_rows(*summed(grams), buckets)

            for b in batches:
                for t in slices(b.column(0), COUNT_SLICE):
                    token, doc = tokens(t)
                    held.append(contexts(token, doc, order, np.flatnonzero(class_of(previous(token, doc)) == own)))
                    n += len(held[-1])
                    if n * order >= HELD:
                        yield from flush()
                        n = 0
            if n:
                yield from flush()

        return run

    words = None
    for own in range(PASSES):
        rows = texts.mapInArrow(count(own), BLOBS)
        for n in range(order, 1, -1):
            rows = by_bucket(rows, buckets).mapInArrow(reducer(n, own, order, uri, buckets), BLOBS)
        rows = written(rows, "language-model-words")
        words = rows if words is None else words.unionByName(rows)
    return counted(words, order, uri, buckets)


class Mapped:
    """The model's arrays in a worker's memory map."""

    now: tuple[str, Mapped] | None = None

    def __init__(self, model: Model) -> None:
        self.model = model
        self.parts: dict[str, HashArray | None] = {}
        self.common: tuple[np.ndarray, ...] | None = None

    @classmethod
    def of(cls, model: Model) -> Mapped:
        if not cls.now or cls.now[0] != model.uri:
            cls.now = (model.uri, cls(model))
        return cls.now[1]

    def of_words(self, words: np.ndarray) -> tuple[np.ndarray, ...]:
        """Of single words how often they were seen, their probability, the total of what follows them and what its discounts leave."""
        m = self.model
        facts = dict(zip(FIELDS, self.find("words", None, words, WORDS), strict=True))
        d, before, total = np.array([0.0, *m.discounts[0]]), facts["before"], max(m.bigram_kinds, 1)
        spare = sum(a * b for a, b in zip(m.discounts[0], m.word_kinds, strict=True)) / total if m.bigram_kinds else 1.0
        single = np.maximum(before - d[np.minimum(before, 3)], 0) / total + spare / (m.words + 1)
        return facts["seen"], single, facts["total"], sum(a * facts[x] for a, x in zip(m.discounts[1], FIELDS[3:], strict=True))

    def of_listed(self, common: np.ndarray, rare: np.ndarray) -> list[np.ndarray]:
        """As of_words, of the frequent words, which are looked up once in a worker, and then of others."""
        if self.common is None:
            self.common = self.of_words(common)
        return [np.concatenate(x) for x in zip(self.common, self.of_words(rare), strict=True)]

    def of_pairs(self, pair: np.ndarray, common: np.ndarray, listed: np.ndarray) -> np.ndarray:
        """The probability of the second word of each pair of numbers in a list of words, the frequent ones first."""
        order, key = ranked(keys(listed[pair.T]))
        pair = pair[:, order]
        c = self.find("2", class_of(listed[pair[0]], self.model.classes), key, COUNTS)[0]
        _, single, total, rest = self.of_listed(common, listed[len(common) :])
        lower, total, rest = single[pair[1]], total[pair[0]], rest[pair[0]]
        less = np.maximum(c - np.array([0.0, *self.model.discounts[1]])[np.minimum(c, 3)], 0)
        p = np.empty(len(order))
        p[order] = np.where(total > 0, (less + rest * lower) / np.maximum(total, 1), lower)
        return p

    def part(self, name: str, kinds: tuple[tuple[int, int], ...]) -> HashArray | None:
        if name not in self.parts:
            blob = _mapped(f"{self.model.uri}/{name}")
            have = HashArray(blob, kinds, self.model.buckets) if blob is not None else None
            if len(self.parts) >= MAPS:
                return have  # goes after its use
            self.parts[name] = have
        return self.parts[name]

    def find(self, kind: str, own: np.ndarray | None, key: np.ndarray, kinds: tuple[tuple[int, int], ...]) -> list[np.ndarray]:
        """The facts of keys in the arrays of a kind (and of their classes); 0 for those the model lacks."""
        out = [np.zeros(len(key), np.int64) for _ in kinds]
        if not len(key):
            return out
        place = bucket_of(key, self.model.buckets)
        place = place if own is None else own * self.model.buckets + place
        order = np.argsort(place.astype(np.uint16) if self.model.buckets * self.model.classes <= 1 << 16 else place, kind="stable")
        cuts = np.flatnonzero(np.diff(place[order], prepend=-1))
        for a, b in zip(cuts, np.append(cuts[1:], len(order)), strict=True):
            at = order[a:b]
            k, bucket = divmod(int(place[at[0]]), self.model.buckets)
            have = self.part(f"{kind}-{bucket}" if own is None else f"{kind}-{k}-{bucket}", kinds)
            if have is not None:
                hit, found = have.find(key[at])
                for f, column in zip(out, found, strict=True):
                    f[at[hit]] = column
        return out

    def seen(self, n: int, grams: np.ndarray) -> np.ndarray:
        """The counts of n-grams of two words or more."""
        return self.find(f"{n}", class_of(grams[:, -2], self.model.classes), keys(grams), COUNTS)[0]

    def probabilities(self, grams: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each row of words the probability of its last word and how often that word was seen."""
        m = self.model
        # every word that occurs, looked up once
        inverse, word = pd.factorize(grams[:, -2:].ravel())
        inverse = inverse.reshape(-1, 2)
        facts = dict(zip(FIELDS, self.find("words", None, word, WORDS), strict=True))
        d = np.array([0.0, *m.discounts[0]])
        total = max(m.bigram_kinds, 1)
        spare = sum(a * b for a, b in zip(m.discounts[0], m.word_kinds, strict=True)) / total if m.bigram_kinds else 1.0
        before = facts["before"]
        single = np.maximum(before - d[np.minimum(before, 3)], 0) / total + spare / (m.words + 1)
        p = single[inverse[:, -1]]
        for n in range(2, m.order + 1):
            order, key = ranked(keys(grams[:, -n:]))
            begin = runs_of(key)
            first, back = order[begin], np.empty(len(order), np.int64)
            back[order] = np.repeat(np.arange(len(begin)), np.diff(np.append(begin, len(order))))
            mine = grams[first, -n:]
            c = self.seen(n, mine)
            if n == 2:
                t, ones, twos, more = (facts[x][inverse[first, 0]] for x in FIELDS[2:])
            else:
                ones, twos, more, extra = self.find(f"context-{n - 1}", class_of(mine[:, -2], m.classes), keys(mine[:, :-1]), FOLLOWERS)
                t = ones + 2 * twos + 3 * more + extra
                # contexts without an entry have one follower that was seen once, if they were seen at all
                bare = np.flatnonzero(t == 0)
                known = c[bare] > 0
                known[~known] = self.seen(n - 1, mine[bare[~known], :-1]) > 0
                t[bare] = ones[bare] = known
            d = np.array([0.0, *m.discounts[n - 1]])
            rest = m.discounts[n - 1][0] * ones + m.discounts[n - 1][1] * twos + m.discounts[n - 1][2] * more
            less = np.maximum(c - d[np.minimum(c, 3)], 0)
            p = np.where(t[back] > 0, (less[back] + rest[back] * p) / np.maximum(t[back], 1), p)
        return p, facts["seen"][inverse[:, -1]]


def score(df: DataFrame, id_col: str, text_col: str, model: Model) -> DataFrame:
    """(id, n_tokens, n_known, base_score, score) of every text: log10 probabilities of the additive
    single-word base and of the model."""

    def run(b):
        mapped = Mapped.of(model)
        found = []
        for t in slices(b.column(1), SCORE_SLICE):
            token, doc = tokens(t)
            p, seen = mapped.probabilities(contexts(token, doc, max(model.order, 2)))
            base = np.log10((seen + 0.1) / (model.tokens + 0.1 * (model.words + 1)))
            n = len(t)
            found.append((np.bincount(doc, minlength=n), np.bincount(doc, seen > 0, minlength=n).astype(np.int64), np.bincount(doc, base, minlength=n), np.bincount(doc, np.log10(p), minlength=n)))
        return pa.record_batch([b.column(0), *(pa.array(np.concatenate(x)) for x in zip(*found, strict=True))], names=[id_col, "n_tokens", "n_known", "base_score", "score"])

    return arrow_map(df.select(id_col, text_col), run, f"`{id_col}` {kind_of(df, id_col)}, n_tokens bigint, n_known bigint, base_score double, score double")


# ---- learning and scoring the same texts


LOWER = bytes(x + 32 if 65 <= x <= 90 else x for x in range(256))
IN_WORD = bytes(int(not x) for x in SEPARATOR)
WHOLE = np.uint64(0xFFFFFFFFFFFFFFFF) >> (np.uint64(64) - np.arange(8, 72, 8, dtype=np.uint64))  # masks of one to eight bytes


def padded(t: Texts, order: int) -> tuple[np.ndarray, np.ndarray]:
    """The tokens of each text after order - 1 start marks, all in one row, and how many there are
    of each text, start marks among them.  Words are hashed eight bytes at a time."""
    raw = t.data.tobytes().translate(LOWER)
    inside = np.frombuffer(raw.translate(IN_WORD), bool)
    before, after = np.zeros((2, len(raw)), bool)
    before[1:], after[:-1] = inside[:-1], inside[1:]
    before[t.offsets[t.offsets < len(raw)]] = False
    after[t.offsets[t.offsets > 0] - 1] = False
    begins, ends = np.flatnonzero(inside > before), np.flatnonzero(inside > after) + 1
    eights = np.ndarray((len(raw) + 1,), "<u8", raw + bytes(8), strides=(1,))
    length = ends - begins
    with np.errstate(over="ignore"):
        word = mix((eights[begins] & WHOLE[np.minimum(length, 8) - 1]) + length.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    long, back = np.flatnonzero(length > 8), 8
    while len(long):
        word[long] = pair_hash(word[long], eights[begins[long] + back] & WHOLE[np.minimum(length[long] - back, 8) - 1])
        back += 8
        long = long[length[long] > back]
    words = np.diff(np.searchsorted(begins, t.offsets))
    sizes = words + order
    out = np.full(int(sizes.sum()), START, np.uint64)
    out[np.arange(len(word)) + np.repeat(np.arange(len(t)) * order + order - 1, words)] = word
    out[np.cumsum(sizes) - 1] = END
    return out, sizes


def text_hashes(token: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """A hash of each text's tokens in their order."""
    begin = np.cumsum(sizes) - sizes
    weight = mix(np.arange(int(sizes.max()), dtype=np.uint64))
    with np.errstate(over="ignore"):
        return mix(np.add.reduceat(token * weight[np.arange(len(token)) - np.repeat(begin, sizes)], begin) + sizes.astype(np.uint64))


def asked_rows(coder: Coder, rare: np.ndarray, number: np.ndarray, token: np.ndarray, at: np.ndarray, order: int, buckets: int, facts: Callable[[np.ndarray], list[np.ndarray]]) -> Iterator[tuple[int, bytes]]:
    """(bucket, blob) of the n-grams that end at some places of a row of tokens, with facts of the places."""
    bucket = bucket_of(pair_hash(token[at - 2], token[at - 1]), buckets)
    at = at[np.argsort(bucket.astype(np.uint16) if buckets <= 1 << 16 else bucket, kind="stable")]
    ends = np.cumsum(np.bincount(bucket, minlength=buckets))
    for k in np.flatnonzero(np.diff(ends, prepend=0)):
        mine = at[ends[k - 1] if k else 0 : ends[k]]
        grams = np.empty((order, len(mine)), np.int32)
        for back in range(order):
            grams[order - 1 - back] = number[mine - back]
        yield int(k), coder.coded(rare, grams, facts(mine))


def in_order(high: np.ndarray, low: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The order that sorts by two columns of whole numbers, and which places in it begin a run of
    equal pairs and of equal high ones.  Exact: where both and the place fit 64 bits, they are sorted as one number."""
    n = len(high)
    first = np.ones((2, n), bool)
    if not n:
        return np.zeros(0, np.int64), *first
    bits = [int(x).bit_length() for x in (n - 1, low.max(), high.max())]
    if sum(bits) <= 64:
        key = (((high.astype(np.uint64) << np.uint64(bits[1])) | low) << np.uint64(bits[0])) | np.arange(n, dtype=np.uint64)
        key.sort()
        order = (key & np.uint64((1 << bits[0]) - 1)).astype(np.int64)
        key >>= np.uint64(bits[0])
        np.not_equal(key[1:], key[:-1], out=first[0, 1:])
        key >>= np.uint64(bits[1])
        np.not_equal(key[1:], key[:-1], out=first[1, 1:])
    else:
        order = np.lexsort((low, high))
        np.not_equal(high[order[1:]], high[order[:-1]], out=first[1, 1:])
        first[0, 1:] = first[1, 1:] | (low[order[1:]] != low[order[:-1]])
    return order, *first


@dataclass
class Level:
    """The n-grams of a bucket whose context stands in several rows: the rows, sorted by context and
    word; where n-grams begin among the rows and contexts among the n-grams; and the counts of n-grams."""

    rows: np.ndarray
    grams: np.ndarray
    contexts: np.ndarray
    count: np.ndarray


def levels(columns: list[np.ndarray], seen: np.ndarray) -> tuple[dict[int, Level], np.ndarray]:
    """What a bucket's rows of words say about orders of three and more; rows were seen once or not.
    A context that stands in one row is in no level: it has one n-gram, as often as the row was seen,
    and so have its longer contexts.  Also of which rows the trigrams count as different ones."""
    order = len(columns)
    last = columns[-1]
    out: dict[int, Level] = {}
    rows, context = None, columns[-2]
    for n in range(3, order + 1):
        there, new, _ = in_order(context, columns[-n] if rows is None else columns[-n][rows])
        begin = np.flatnonzero(new)
        size = np.diff(np.append(begin, len(new)))
        several = size > 1
        keep = there[np.repeat(several, size)]
        rows = keep if rows is None else rows[keep]
        context = np.repeat(np.arange(int(several.sum())), size[several])
        there, new, wide = in_order(context, last[rows])
        rows, context = rows[there], context[there]
        begin = np.flatnonzero(new)
        out[n] = Level(rows, begin, np.flatnonzero(wide[begin]), begin[:0])
    once = seen  # at each order, one row of each different n-gram that was seen
    for n in range(order, 2, -1):
        x = out[n]
        x.count = np.add.reduceat(once[x.rows], x.grams, dtype=np.int64) if len(x.rows) else np.zeros(0, np.int64)
        once = (once > 0).astype(np.int64)
        once[x.rows] = 0
        once[x.rows[x.grams]] = x.count > 0
    return out, once


def pairs_of(columns: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """The rows sorted by their last two words, and where pairs begin among them."""
    rows, new, _ = in_order(columns[-2], columns[-1])
    return rows, np.flatnonzero(new)


def joint_probabilities(columns: list[np.ndarray], words: np.ndarray, common: np.ndarray, seen: np.ndarray, model: Model, mapped: Mapped) -> np.ndarray:
    """The probability of each row's last word; pairs and single words come from the mapped arrays."""
    rows, begin = pairs_of(columns)
    p = np.empty(len(rows))
    p[rows] = np.repeat(mapped.of_pairs(np.stack([c[rows[begin]] for c in columns[-2:]]), common, words), np.diff(np.append(begin, len(rows))))
    found, _ = levels(columns, seen)
    for n in range(3, model.order + 1):
        x, (a, b, e) = found[n], model.discounts[n - 1]
        before = p[x.rows]
        p = np.where(seen > 0, max(1 - a, 0) + a * p, p)
        if not len(x.rows):
            continue
        c, size = x.count, np.diff(np.append(x.contexts, len(x.count)))
        total = np.add.reduceat(c, x.contexts)
        rest = np.add.reduceat(np.array([0.0, a, b, e])[np.minimum(c, 3)], x.contexts)
        less = np.maximum(c - np.array([0.0, a, b, e])[np.minimum(c, 3)], 0)
        total, rest = np.repeat(total, size), np.repeat(rest, size)
        own, lower = np.where(total > 0, less / np.maximum(total, 1), 0.0), np.where(total > 0, rest / np.maximum(total, 1), 1.0)
        size = np.diff(np.append(x.grams, len(x.rows)))
        p[x.rows] = np.repeat(own, size) + np.repeat(lower, size) * before
    return p


def fit_and_score(df: DataFrame, id_col: str, text_col: str, train: Column, order: int = ORDER) -> tuple[DataFrame, Model]:
    """As score after fit on the rows where train is true, for order 3 or more; the model's
    arrays hold pairs and single words only."""
    uri = new_path(df.sparkSession, "language-model")
    size = df.select(F.sum(F.octet_length(text_col))).first()[0] or 0
    buckets, classes, most = max(1, -(-size // (JOIN_BYTES * JOIN_PASSES))), JOIN_PASSES, JOIN_HELD
    rows = df.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.coalesce(train, F.lit(False)).alias("train"))

    def held(batches, columns: tuple[int, ...]):
        """(columns, tokens, sizes) of many texts."""
        parts, n = [], 0

        def joined():
            return [pa.concat_arrays(x) for x in zip(*(p[0] for p in parts), strict=True)], *(np.concatenate([p[k] for p in parts]) for k in (1, 2))

        for b in batches:
            for t in slices(b.column(1), COUNT_SLICE):
                parts.append(([b.column(k).slice(t.first, len(t)) for k in columns], *padded(t, order)))
                n += len(parts[-1][1])
                if n >= most:
                    yield joined()
                    parts, n = [], 0
        if parts:
            yield joined()

    def places(token: np.ndarray, sizes: np.ndarray, own: int) -> np.ndarray:
        """Where the tokens of a class are."""
        real = np.ones(len(token), bool)
        begin = np.cumsum(sizes) - sizes
        for k in range(order - 1):
            real[begin + k] = False
        real[1:] &= class_of(token[:-1], classes) == own
        return np.flatnonzero(real)

    def frequent(batches):
        for _, token, _ in held(batches, ()):
            number, words = pd.factorize(token)
            n = np.bincount(number, minlength=len(words))
            often = np.flatnonzero(n > 3)
            yield pa.record_batch([pa.array(words[often].view(np.int64)), pa.array(n[often])], names=["word", "n"])

    common = rows.mapInArrow(frequent, "word bigint, n bigint").groupBy("word").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "word").limit(COMMON).select("word").toPandas()["word"]
    _store(f"{uri}/common", struct.pack("<Q", len(common)) + common.to_numpy(np.int64).tobytes())

    def count(own: int):
        def run(batches):
            for _, token, sizes in held(batches, ()):
                number, rare = Coder.of(uri).numbers(token)
                for bucket, blob in asked_rows(Coder.of(uri), rare, number, token, places(token, sizes, own), order, buckets, lambda mine: []):
                    yield pa.record_batch([pa.array([bucket], pa.int32()), pa.array([blob], pa.binary())], names=["bucket", "blob"])

        return run

    def read(blob: bytes, n: int) -> tuple[np.ndarray, list[np.ndarray]]:
        return Coder.of(uri).unpack(blob, n)

    def reduce(batches):
        coder = Coder.of(uri)
        for bucket, blobs in _by_bucket(batches):
            columns, listed, _ = coder.joined(blobs, order)
            blobs.clear()
            seen = np.ones(len(columns[0]), np.int64)
            found, once = levels(columns, seen)
            for n, x in found.items():
                kinds = [int((x.count == k).sum()) for k in (1, 2, 3, 4)]
                alone = len(seen) - len(x.rows)  # rows whose context stands nowhere else
                counts = [n, len(x.count) + alone, len(x.count) + alone, len(seen), kinds[0] + alone, *kinds[1:]]
                yield pa.record_batch([pa.array([bucket], pa.int32()), pa.array([b"\xff" + np.array(counts, np.int64).tobytes()], pa.binary())], names=["bucket", "blob"])
            rows, begin = pairs_of(columns)
            pair = np.stack([c[rows[begin]] for c in columns[-2:]]).astype(np.int32)
            before, often = np.add.reduceat(once[rows], begin), np.diff(np.append(begin, len(rows)))
            to = bucket_of(keys(listed[pair.T]), buckets)
            there = np.argsort(to.astype(np.uint16) if buckets <= 1 << 16 else to, kind="stable")
            ends = np.cumsum(np.bincount(to, minlength=buckets))
            for k in np.flatnonzero(np.diff(ends, prepend=0)):
                mine = there[ends[k - 1] if k else 0 : ends[k]]
                none = np.zeros(len(mine), np.int8)
                blob = coder.coded(listed[len(coder.common) :], pair[:, mine], [before[mine], often[mine], none, none, none, none])
                yield pa.record_batch([pa.array([k], pa.int32()), pa.array([blob], pa.binary())], names=["bucket", "blob"])

    words = None
    for own in range(classes):
        pairs = by_bucket(rows.where("train").mapInArrow(count(own), BLOBS), buckets).mapInArrow(reduce, BLOBS)
        told = written(by_bucket(pairs, buckets).mapInArrow(reducer(2, own, order, uri, buckets, read), BLOBS), "language-model-words")
        words = told if words is None else words.unionByName(told)
    model = counted(words, order, uri, buckets, classes)
    short = replace(model, order=2)
    sent = "bucket int, part bigint, of_texts boolean, blob binary"
    names = sent.replace(" int", "").replace(" bigint", "").replace(" boolean", "").replace(" binary", "").split(", ")

    def row(bucket: int, part: int, of_texts: bool, blob: bytes) -> pa.RecordBatch:
        return pa.record_batch([pa.array([bucket], pa.int32()), pa.array([part], pa.int64()), pa.array([of_texts]), pa.array([blob], pa.binary())], names=names)

    def ask(own: int):
        """A blob of n-grams for each bucket, and one of the texts that they are from."""

        def run(batches):
            part = TaskContext.get().partitionId() << 32
            for (ids, learn), token, sizes in held(batches, (0, 2)):
                text = text_hashes(token, sizes)
                at = places(token, sizes, own)
                doc = np.repeat(np.arange(len(sizes), dtype=np.int32), sizes)
                coder = Coder.of(uri)
                number, rare = coder.numbers(token)
                sign = np.bitwise_xor.reduce(mix(text + np.arange(len(text), dtype=np.uint64)), keepdims=True)
                asked = np.bincount(doc[at], minlength=len(sizes))
                facts = [sizes - order + 1, *(np.zeros(len(sizes), k) for k in (np.int64, np.float64))]
                if own == 0:  # the base needs no n-grams, so one pass is enough
                    mapped = Mapped.of(short)
                    seen = mapped.of_listed(coder.common, rare)[0]
                    base = np.log10((seen + 0.1) / (model.tokens + 0.1 * (model.words + 1)))
                    begin = np.cumsum(sizes) - sizes
                    real = np.ones(len(token), bool)
                    for k in range(order - 1):
                        real[begin + k] = False
                    facts[1:] = (np.add.reduceat(np.where(real, x[number], 0), begin) for x in ((seen > 0).astype(np.int64), base))
                told = pa.record_batch([ids, *(pa.array(x) for x in (text.view(np.int64), *facts, asked, np.full(len(sizes), sign[0])))], names=["id", "text", "n_tokens", "n_known", "base_score", "asked", "sign"])
                sink = pa.BufferOutputStream()
                with pa.ipc.new_stream(sink, told.schema) as out:
                    out.write_batch(told)
                yield row(part % buckets, part, True, sink.getvalue().to_pybytes())
                learn = learn.to_numpy(zero_copy_only=False).astype(np.uint8)

                def of_texts(mine: np.ndarray) -> list[np.ndarray]:
                    of = doc[mine]
                    return [np.diff(of, prepend=0), learn[of[runs_of(of)]], sign]

                for bucket, blob in asked_rows(coder, rare, number, token, at, order, buckets, of_texts):
                    yield row(bucket, part, False, blob)
                part += 1

        return run

    def answer(batches):
        """For each blob the sum of log10 probabilities of each text."""

        def answered(blobs, parts):
            columns, listed, facts = Coder.of(uri).joined(blobs, order)
            blobs.clear()
            told, seen = [], []
            for part, (doc, learn, sign) in zip(parts, facts, strict=True):
                doc = np.cumsum(doc, dtype=np.int64)
                runs = runs_of(doc)
                told.append((part, runs, doc[runs], len(doc), sign))
                seen.append(np.repeat(learn, np.diff(np.append(runs, len(doc)))).astype(np.int64))
            p = np.log10(joint_probabilities(columns, listed, Coder.of(uri).common, np.concatenate(seen), model, Mapped.of(short)))
            begin = 0
            for part, runs, docs, n, sign in told:
                yield row(0, part, False, pack([docs, np.diff(np.append(runs, n)), sign, np.add.reduceat(p[begin : begin + n], runs).view(np.uint64)]))
                begin += n

        now, blobs, parts = None, [], []
        for b in batches:
            for bucket, part, of_texts, blob in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if bucket != now:
                    if blobs:
                        yield from answered(blobs, parts)
                    now, blobs, parts = bucket, [], []
                if of_texts:
                    yield row(0, part, True, blob)
                    continue
                blobs.append(blob)
                parts.append(part)
        if blobs:
            yield from answered(blobs, parts)

    def gather(batches):
        """The texts of a part with their sums."""
        now, texts, blobs = None, None, []

        def whole():
            score, got = np.zeros(texts.num_rows), np.zeros(texts.num_rows, np.int64)
            for blob in blobs:
                docs, n, sign, sums = unpack(blob)
                if sign[0] != texts.column("sign")[0].as_py():
                    raise RuntimeError("a part of the table was read again in another order")
                score[docs] += sums.astype(np.uint64).view(np.float64)
                got[docs] += n
            if (got != texts.column("asked").to_numpy()).any():
                raise RuntimeError("a part of the table was read again in another order")
            return pa.record_batch([*(texts.column(k) for k in range(5)), pa.array(score)], names=["id", "text", "n_tokens", "n_known", "base_score", "score"])

        for b in batches:
            for part, of_texts, blob in zip(*(b.column(k).to_pylist() for k in (1, 2, 3)), strict=True):
                if part != now:
                    if texts is not None:
                        yield whole()
                    now, texts, blobs = part, None, []
                if of_texts:
                    texts = pa.ipc.open_stream(blob).read_next_batch()
                else:
                    blobs.append(blob)
        if texts is not None:
            yield whole()

    scores = None
    for own in range(classes):
        asked = rows.mapInArrow(ask(own), sent).repartition(buckets, "bucket").sortWithinPartitions("bucket")
        told = asked.mapInArrow(answer, sent).repartition(buckets, "part").sortWithinPartitions("part")
        told = written(told.mapInArrow(gather, f"id {kind_of(rows, 'id')}, text bigint, n_tokens bigint, n_known bigint, base_score double, score double"), "language-model-scores")
        scores = told if scores is None else scores.unionByName(told)
    # each row has come once in each pass; equal ids with equal texts are one group
    one = scores.groupBy("id", "text").agg((F.count("*") / classes).cast("int").alias("copies"), F.max("n_tokens").alias("n_tokens"), F.max("n_known").alias("n_known"), F.sum("base_score").alias("base_score"), F.sum("score").alias("score"))
    one = one.withColumn("copy", F.explode(F.array_repeat(F.lit(0), F.col("copies"))))
    return one.select(F.col("id").alias(id_col), "n_tokens", "n_known", *((F.col(x) / F.col("copies")).alias(x) for x in ("base_score", "score"))), model
