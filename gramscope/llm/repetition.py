"""Quality rules on repetition inside a document, from a suffix array over its bytes.

Two neighbours in suffix order share their longest common prefix; intervals of neighbours that share ``min_length``
bytes or more are the repeated substrings that can't be made longer to the right. Their occurrences, united, are
the covered bytes. A document is rejected if more than ``max_covered`` of its bytes are covered, if its longest
repeat is longer than ``max_longest`` bytes, or if more than ``max_frequent`` of its bytes are frequent: part of
``SHORT`` bytes that occur three times within ``NEAR`` bytes, or of ``min_length`` bytes that occur three times
anywhere. Occurrences may overlap, so runs count; a sentence that comes twice isn't frequent.

Suffixes are sorted by prefix doubling from 7 bytes, for some hundred documents at once; only suffixes that still
tie are sorted again. Common prefixes come from the ranks of the levels, longest first.

Defined results: a null or empty text has nothing covered and is kept. Repeated rows each get their row; a null
doc_id stays null. Extra columns are ignored. A repeat never spans two documents.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import chunks, id_and_text, read

MIN_LENGTH, MAX_COVERED, MAX_LONGEST, MAX_FREQUENT = 32, 0.9, 600, 0.5
FIRST = 7
#: Frequent are bytes of so short a substring, from FIRST to twice that; chance repeats of prose grow with the text, so they must be near.
SHORT, NEAR = 12, 4096
SCHEMA = "doc_id long, n_bytes long, covered double, longest_repeat long, frequent double, keep boolean"


def _ranks(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of the keys, and for each place in the order whether its key is a new one."""
    order = np.argsort(key)
    ordered = key[order]
    new = np.empty(len(key), bool)
    new[:1] = True
    np.not_equal(ordered[1:], ordered[:-1], out=new[1:])
    return order, new


def _groups(new: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For places in order: the place where the group begins, and whether the group has company."""
    starts = np.flatnonzero(new)
    size = np.diff(np.append(starts, len(new)))
    return np.repeat(starts, size), np.repeat(size > 1, size)


def _thrice(rank: np.ndarray, height: int, width: int, near: int | None = None) -> np.ndarray:
    """Positions of the substrings of ``width`` bytes that occur three times, within ``near`` bytes if that is given.

    rank: of the prefixes of ``height`` bytes, width / 2 at least, with one more at the end. Prefixes that tie are whole ones.
    """
    n = len(rank) - 1
    at = np.flatnonzero(np.bincount(rank[:n], minlength=1)[rank[:n]] > 2)
    key = rank[at] * (n + 1) + rank[np.minimum(at + width - height, n)]
    order = np.argsort(key, kind="stable")  # equal ones by position
    at, key = at[order], key[order]
    same = key[2:] == key[:-2]
    if near is not None:
        same &= at[2:] - at[:-2] <= near
    first = np.flatnonzero(same)
    hit = np.zeros(len(at), bool)
    for k in range(3):
        hit[first + k] = True
    return at[hit]


def repeats(data: np.ndarray, doc: np.ndarray, end: np.ndarray, min_length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(position, length) of the longest repeat that starts at each position where one of ``min_length`` does, and
    where frequent substrings of ``SHORT`` and of ``min_length`` bytes start.

    data: bytes of up to 255 documents one after the other; doc: the document of each byte; end: where it ends.
    """
    n = len(data)
    if min_length < FIRST:
        raise ValueError(f"min_length must be {FIRST} at least")
    none = np.zeros(0, np.int64)
    if n == 0:
        return none, none, none, none
    padded = np.zeros(n + FIRST, np.uint64)
    padded[:n] = data + np.uint64(1)  # UTF-8 has no byte 0xff, so 0 can mark the end
    key = doc.astype(np.uint64)
    left = (end[doc] - np.arange(n)).astype(np.int64)
    for k in range(FIRST):
        nxt = padded[k : k + n]
        key = (key << np.uint64(8)) | (nxt if k == 0 else np.where(left > k, nxt, np.uint64(0)))
    order, new = _ranks(key)
    begin, company = _groups(new)
    rank = np.empty(n + 1, np.int64)
    rank[order] = begin + 1
    rank[n] = 0
    short = _thrice(rank, FIRST, SHORT, NEAR)
    levels, h, active = [rank], FIRST, order[company]
    final = rank.copy()
    while len(active):
        beyond = np.where(left[active] > h, final[np.minimum(active + h, n)], 0)
        key = final[active] * (n + 1) + beyond
        o, new = _ranks(key)
        active = active[o]
        # groups of the old rank are contiguous in the new order: count from where each began
        old = final[active]
        first_of_old = np.concatenate([[True], old[1:] != old[:-1]])
        offset = np.arange(len(active)) - np.repeat(np.flatnonzero(first_of_old), np.diff(np.append(np.flatnonzero(first_of_old), len(active))))
        begin, company = _groups(new)
        fresh = final.copy()
        fresh[active] = (old + offset)[begin]
        final = fresh
        h *= 2
        if h <= min_length:
            levels = [final]
        else:
            levels.append(final)
        active = active[company]
    if h <= min_length:
        return none, none, short, none
    # the level at or below min_length comes first in levels; which h it is follows from the last
    heights = [h >> (len(levels) - 1 - i) for i in range(len(levels))]
    thrice = _thrice(levels[0], heights[0], min_length)
    base = levels[0][:n]
    _, c = np.unique(base, return_inverse=True)
    tied = np.flatnonzero((np.bincount(c) > 1)[c])
    if not len(tied):
        return none, none, short, thrice
    suffix = tied[np.argsort(final[tied], kind="stable")]
    a, b = suffix[:-1], suffix[1:]
    same = base[a] == base[b]
    a, b = a[same], b[same]
    lcp = np.zeros(len(a), np.int64)
    for level, height in zip(reversed(levels), reversed(heights)):
        x, y = a + lcp, b + lcp
        ok = (x < end[doc[a]]) & (y < end[doc[b]])
        match = ok & (level[np.minimum(x, n)] == level[np.minimum(y, n)])
        lcp += np.where(match, height, 0)
    going = np.arange(len(a))  # what is left is shorter than the lowest level
    while len(going):
        x, y = a[going] + lcp[going], b[going] + lcp[going]
        match = (x < end[doc[a[going]]]) & (y < end[doc[b[going]]]) & (data[np.minimum(x, n - 1)] == data[np.minimum(y, n - 1)])
        going = going[match]
        lcp[going] += 1
    long = lcp >= min_length
    pos = np.concatenate([a[long], b[long]])
    length = np.concatenate([lcp[long], lcp[long]])
    best = np.zeros(n, np.int64)
    np.maximum.at(best, pos, length)
    at = np.flatnonzero(best)
    return at, best[at], short, thrice


def _covered(doc: np.ndarray, n: int, spans: list[tuple[np.ndarray, np.ndarray | int]]) -> np.ndarray:
    """Bytes of each document that lie in spans of (positions, lengths)."""
    if not len(doc):
        return np.zeros(n, np.int64)
    edge = np.zeros(len(doc) + 1, np.int64)
    for at, length in spans:
        np.add.at(edge, at, 1)
        np.add.at(edge, at + length, -1)
    return np.bincount(doc, weights=np.cumsum(edge)[:-1] > 0, minlength=n).astype(np.int64)


def measure(texts: list[str | None], min_length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes, covered bytes and longest repeat of each text."""
    return measure_all(texts, min_length)[:3]


def measure_all(texts: list[str | None], min_length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Bytes, covered bytes, longest repeat and frequent bytes of each text."""
    n = len(texts)
    raw = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    size = np.array([len(r) for r in raw], np.int64)
    end = np.cumsum(size)
    data = np.frombuffer(b"".join(raw), np.uint8).astype(np.uint64)
    doc = np.repeat(np.arange(n), size)
    at, length, short, thrice = repeats(data, doc, end, min_length)
    longest = np.zeros(n, np.int64)
    np.maximum.at(longest, doc[at], length)
    return size, _covered(doc, n, [(at, length)]), longest, _covered(doc, n, [(short, SHORT), (thrice, min_length)])


def _rows(texts: list[str | None]) -> Iterator[slice]:
    for part in chunks(texts, [len(t or "") for t in texts], 400_000):
        for s in range(part.start, part.stop, 255):
            yield slice(s, min(s + 255, part.stop))


def _verdicts(texts: list[str | None], min_length: int, max_covered: float, max_longest: int, max_frequent: float = MAX_FREQUENT) -> tuple[np.ndarray, ...]:
    got = [measure_all(texts[part], min_length) for part in _rows(texts)]
    size, covered, longest, frequent = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (list(zip(*got)) or [()] * 4))
    share, often = covered / np.maximum(size, 1), frequent / np.maximum(size, 1)
    return size, np.round(share, 6), longest, np.round(often, 6), (share <= max_covered) & (longest <= max_longest) & (often <= max_frequent)


def repetition(docs: DataFrame, min_length: int = MIN_LENGTH, max_covered: float = MAX_COVERED, max_longest: int = MAX_LONGEST, max_frequent: float = MAX_FREQUENT) -> DataFrame:
    """(doc_id, n_bytes, covered, longest_repeat, frequent, keep) of every document."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = _verdicts(batch.column(1).to_pylist(), min_length, max_covered, max_longest, max_frequent)
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, found)], ["doc_id", "n_bytes", "covered", "longest_repeat", "frequent", "keep"])

    return id_and_text(docs).mapInArrow(kernel, SCHEMA)


def without_repetitive(docs: DataFrame, text_col: str = "text", min_length: int = MIN_LENGTH, max_covered: float = MAX_COVERED, max_longest: int = MAX_LONGEST, max_frequent: float = MAX_FREQUENT) -> DataFrame:
    """The rows of docs that pass, with all their columns."""

    def keep(texts: pa.Array) -> pa.Array:
        return pa.array(_verdicts(texts.to_pylist(), min_length, max_covered, max_longest, max_frequent)[-1])

    return docs.where(F.arrow_udf(keep, "boolean")(F.col(text_col).cast("string")))


def op9_quality_rules(spark, sf_dir: str) -> DataFrame:
    return repetition(read(spark, sf_dir, "documents"))
