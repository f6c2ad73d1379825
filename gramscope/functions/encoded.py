"""Models of texts in all their encodings, counted once for each text instead of once for each encoding.

Every encoder works character by character, so the byte grams that start in a character follow from it and the characters after it: texts
are counted as runs of ``max_n`` characters by language, and only the distinct runs are encoded. Of word grams the most frequent are wanted,
and a gram is no more frequent than the words or shorter grams in it: with the count of the last word kept as a bound, grams of two words
are counted where both words reach it, grams of three where both halves do. That is exact, and leaves few grams to shuffle.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.encodings import LANGUAGES, encode_bytes
from .grams import CHUNK

ENCODINGS = {lang: [e for e, langs in LANGUAGES.items() if lang in langs] for lang in sorted({x for ls in LANGUAGES.values() for x in ls})}
RUN = 4


def pairs_of(label: str | None) -> list[tuple[str, str]]:
    """(pair, encoding) of a text: of its language, or of each ``variant|lang`` where several, joined by ``+``, share the text."""
    return [(f"{lang}::{e}", e) for lang in (label or "").split("+") for e in ENCODINGS.get(lang.rpartition("|")[2], [])]


def _texts(batch: pa.RecordBatch) -> Iterator[tuple[str, pa.Array]]:
    """(language, its texts) of a batch (lang, text), without null ones."""
    langs, texts = batch.column(0), batch.column(1)
    for lang in langs.unique().to_pylist():
        if pairs_of(lang):
            yield lang, texts.filter(pc.and_(pc.equal(langs, lang), pc.is_valid(texts)))


# --- bytes


def _runs(texts: list[str]) -> tuple[list[str], np.ndarray]:
    """The distinct runs of RUN characters, shorter at the end of a text, and their counts."""
    codes = np.frombuffer("".join(texts).encode("utf-32-le"), np.uint32)
    if not len(codes):
        return [], np.zeros(0, np.int64)
    letters = np.flatnonzero(np.bincount(codes))
    if len(letters) >= 1 << 16:
        runs = Counter(t[i : i + RUN] for t in texts for i in range(len(t)))
        return list(runs), np.array(list(runs.values()))
    number = np.zeros(letters[-1] + 1, np.uint64)
    number[letters] = np.arange(1, len(letters) + 1)
    at = np.zeros(len(codes) + RUN, np.uint64)
    at[: len(codes)] = number[codes]
    key, ends = np.zeros(len(codes), np.uint64), np.cumsum([len(t) for t in texts if t])
    bits = np.uint64(int(len(letters)).bit_length())
    for i in range(RUN):
        part = at[i : i + len(codes)].copy()
        for j in range(1, i + 1):
            part[ends[ends >= j] - j] = 0
        key = (key << bits) | part
    if int(bits) * RUN <= 32:
        key = key.astype(np.uint32)
    keys, counts = np.unique(key, return_counts=True)
    keys, mask = keys.astype(np.uint64), np.uint64((1 << int(bits)) - 1)
    names = np.array(["", *map(chr, letters)], object)
    out = names[((keys >> (bits * np.uint64(RUN - 1))) & mask).astype(int)]
    for i in range(1, RUN):
        out = out + names[((keys >> (bits * np.uint64(RUN - 1 - i))) & mask).astype(int)]
    return out.tolist(), counts


def _count_runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total: dict[str, Counter] = {}
    for batch in batches:
        for lang, texts in _texts(batch):
            held, size = [], 0
            counter = total.setdefault(lang, Counter())
            for t in [*texts.to_pylist(), None]:
                if t is not None:
                    held.append(t)
                    size += len(t)
                if size >= 2 * CHUNK or t is None:
                    runs, counts = _runs(held)
                    for g, c in zip(runs, counts.tolist()):
                        counter[g] += c
                    held, size = [], 0
            if len(counter) > CHUNK:
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(counter)), pa.array(counter.keys(), pa.string()), pa.array(counter.values(), pa.int64())], ["lang", "run", "cnt"])
                counter.clear()
    for lang, counter in total.items():
        yield pa.RecordBatch.from_arrays([pa.array([lang] * len(counter), pa.string()), pa.array(counter.keys(), pa.string()), pa.array(counter.values(), pa.int64())], ["lang", "run", "cnt"])


def byte_gram_counts(docs: DataFrame, max_n: int = RUN) -> DataFrame:
    """(pair, gram_key, cnt) of (lang, text) in all encodings of the language, for orders up to RUN."""

    def expand(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            total: dict[str, dict[int, int]] = {}
            for lang, run, cnt in zip(*(c.to_pylist() for c in batch.columns)):
                keys: dict[str, list[int]] = {}
                for pair, e in pairs_of(lang):
                    if e not in keys:
                        data, keys[e] = encode_bytes(run, e), []
                        for i in range(len(data) if len(run) == 1 else len(encode_bytes(run[0], e))):
                            key = 0
                            for n, b in enumerate(data[i : i + max_n], 1):
                                key = key << 8 | b
                                keys[e].append(n << 56 | key)
                    counter = total.setdefault(pair, {})
                    for key in keys[e]:
                        counter[key] = counter.get(key, 0) + cnt
            for pair, counter in total.items():
                yield pa.RecordBatch.from_arrays([pa.array([pair] * len(counter)), pa.array(counter.keys(), pa.int64()), pa.array(counter.values(), pa.int64())], ["pair", "gram_key", "cnt"])

    runs = docs.select(F.col("lang").cast("string"), F.col("text").cast("string")).mapInArrow(_count_runs, "lang string, run string, cnt long")
    runs = runs.groupBy("lang", "run").agg(F.sum("cnt").alias("cnt"))
    return runs.mapInArrow(expand, "pair string, gram_key long, cnt long").groupBy("pair", "gram_key").agg(F.sum("cnt").alias("cnt"))


# --- words


BLANKS = "\t\r\n"
WIDE = "utf-16le"


def token(piece: str, first: bool, encoding: str) -> str | None:
    """What a run of characters between blanks becomes in an encoding that is read as UTF-8; None for no word.

    In UTF-16 the second byte of the blank before goes to the word, which so is never empty."""
    if encoding != WIDE:
        return (piece if encoding == "utf-8" or piece.isascii() else encode_bytes(piece, encoding).decode("utf-8", "replace")) or None
    if piece.isascii():
        return "\0".join(piece if first else ["", *piece]) + "\0" if piece or not first else None
    return ("" if first else "\0") + encode_bytes(piece, WIDE).decode("utf-8", "replace") or None


def _odd(text: str) -> bool:
    """Whether UTF-16 has bytes of blanks inside other characters."""
    return any(ord(c) > 255 and {ord(c) & 255, ord(c) >> 8 & 255} & {9, 10, 13, 32} or ord(c) > 0xFFFF for c in text)


def _pieces(texts: pa.Array) -> tuple[list[str], np.ndarray, np.ndarray]:
    """The distinct pieces between blanks, and for every piece its number and that of its text."""
    for b in BLANKS:
        texts = pc.replace_substring(texts, b, " ")
    lists = pc.split_pattern(texts, " ")
    doc = np.repeat(np.arange(len(lists)), pc.list_value_length(lists).to_numpy(zero_copy_only=False))
    coded = pc.dictionary_encode(lists.flatten())
    return coded.dictionary.to_pylist(), coded.indices.to_numpy(zero_copy_only=False).astype(np.int64), doc


def _streams(lang: str, texts: pa.Array) -> Iterator[tuple[list[tuple[str, str]], list[tuple], np.ndarray, np.ndarray]]:
    """(pairs, what pieces are, number of each piece, its text) of the texts of a language: those where the words are those of the text, and UTF-16."""
    names, at, doc = _pieces(texts)
    real = np.array([bool(p) for p in names], bool)[at] if names else np.zeros(0, bool)
    wide = [(pair, e) for pair, e in pairs_of(lang) if e == WIDE]
    yield [(pair, e) for pair, e in pairs_of(lang) if e != WIDE], [(p, False) for p in names], at[real], doc[real]
    if wide:
        first = np.ones(len(at), bool)
        first[1:] = doc[1:] != doc[:-1]
        odd = {i for i in np.flatnonzero([ord(max(p, default="a")) > 255 for p in names]).tolist() if _odd(names[i])}
        bad = np.unique(doc[np.isin(at, list(odd))]) if odd else np.zeros(0, int)
        plain = ~np.isin(doc, bad)
        yield wide, [(p, f) for p in names for f in (False, True)], (at * 2 + first)[plain], doc[plain]
        if len(bad):  # such texts are read as they are
            known: dict[str, int] = {}
            rows = [(known.setdefault(w, len(known)), i) for i in bad.tolist() for w in encode_bytes(texts[i].as_py(), WIDE).translate(bytes.maketrans(b"\t\r\n", b"   ")).decode("utf-8", "replace").split(" ") if w]
            yield wide, [(w, None) for w in known], np.array([a for a, _ in rows], np.int64), np.array([d for _, d in rows], np.int64)


def _token(what: tuple, encoding: str) -> str | None:
    return what[0] if what[1] is None else token(*what, encoding)


def _unigrams(docs: DataFrame) -> DataFrame:
    """(pair, gram, cnt) of single words."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lang, texts in _texts(batch):
                for pairs, names, at, _ in _streams(lang, texts):
                    n = np.bincount(at, minlength=len(names))
                    some = np.flatnonzero(n)
                    wide = any(e == WIDE for _, e in pairs)
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(some), pa.string()), pa.array([wide] * len(some), pa.bool_()), pa.array([names[i][1] for i in some], pa.bool_()), pa.array([names[i][0] for i in some], pa.string()), pa.array(n[some], pa.int64())], ["lang", "wide", "first", "piece", "cnt"])

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            total: dict[tuple[str, str], int] = {}
            for lang, wide, first, piece, cnt in zip(*(c.to_pylist() for c in batch.columns)):
                for pair, e in pairs_of(lang):
                    if wide == (e == WIDE) and (t := _token((piece, first), e)):
                        total[pair, t] = total.get((pair, t), 0) + cnt
            yield pa.RecordBatch.from_arrays([pa.array([p for p, _ in total], pa.string()), pa.array([t for _, t in total], pa.string()), pa.array(total.values(), pa.int64())], ["pair", "gram", "cnt"])

    keys = ["lang", "wide", "first", "piece"]
    pieces = docs.mapInArrow(count, "lang string, wide boolean, first boolean, piece string, cnt long").groupBy(*keys).agg(F.sum("cnt").alias("cnt"))
    return pieces.mapInArrow(read, "pair string, gram string, cnt long").groupBy("pair", "gram").agg(F.sum("cnt").alias("cnt"))


def _longer(docs: DataFrame, n: int, wordset: dict[str, dict[str, int]], grams: dict[str, set[tuple[int, int]]]) -> DataFrame:
    """(pair, gram, cnt) of grams of n words, all of them in the pair's word set and, for three, both halves among its grams of two."""
    shared = docs.sparkSession.sparkContext.broadcast((wordset, grams))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wordset, grams = shared.value
        halves = {p: np.array(sorted(a * len(wordset[p]) + b for a, b in g), np.int64) for p, g in grams.items()}
        spelled = {p: list(w) for p, w in wordset.items()}
        total: dict[str, Counter] = {}
        for batch in batches:
            for lang, texts in _texts(batch):
                for pairs, names, at, doc in _streams(lang, texts):
                    for pair, e in pairs:
                        known = wordset.get(pair, {})
                        ids = np.array([known.get(_token(w, e), -1) for w in names], np.int64)[at] if names else at
                        v = len(known)
                        two = (ids[:-1] >= 0) & (ids[1:] >= 0) & (doc[:-1] == doc[1:])
                        key = ids[:-1] * v + ids[1:]
                        if n == 3:
                            two &= np.isin(key, halves.get(pair, np.zeros(0, np.int64)))
                            two, key = two[:-1] & two[1:], key[:-1] * v + ids[2:]
                        keys, counts = np.unique(key[two], return_counts=True)
                        counter = total.setdefault(pair, Counter())
                        for k, c in zip(keys.tolist(), counts.tolist()):
                            counter[k] += c
        for pair, counter in total.items():
            w = spelled.get(pair, [])
            split = lambda k, v=len(w): (k // v, k % v) if n == 2 else (k // v // v, k // v % v, k % v)
            yield pa.RecordBatch.from_arrays([pa.array([pair] * len(counter), pa.string()), pa.array([" ".join(w[i] for i in split(k)) for k in counter], pa.string()), pa.array(counter.values(), pa.int64())], ["pair", "gram", "cnt"])

    return docs.mapInArrow(count, "pair string, gram string, cnt long").groupBy("pair", "gram").agg(F.sum("cnt").alias("cnt"))


def word_gram_counts(docs: DataFrame, keep: int, max_w: int = 3) -> DataFrame:
    """(pair, n, gram, cnt) of (lang, text) in all encodings, read as UTF-8: of longer grams those that may be among the ``keep`` most frequent."""
    from ..session import cut

    docs = docs.select(F.col("lang").cast("string"), F.col("text").cast("string"))
    one = cut(_unigrams(docs))
    from pyspark.sql import Window

    top = one.withColumn("pos", F.row_number().over(Window.partitionBy("pair").orderBy(F.desc("cnt")))).where(F.col("pos") <= keep)
    least = top.groupBy("pair").agg(F.min("cnt").alias("least"), F.count("*").alias("held")).withColumn("least", F.when(F.col("held") < keep, 0).otherwise(F.col("least")))
    least = {r["pair"]: r["least"] for r in least.collect()}
    bound = F.create_map(*[F.lit(x) for kv in least.items() for x in kv]) if least else F.create_map().cast("map<string,bigint>")
    often = lambda df: [tuple(r) for r in df.where(F.col("cnt") >= bound[F.col("pair")]).select("pair", "gram").collect()]
    wordset: dict[str, dict[str, int]] = {}
    for pair, w in sorted(often(one)):
        known = wordset.setdefault(pair, {})
        known[w] = len(known)
    out, grams = one.select("pair", F.lit(1).alias("n"), "gram", "cnt"), {}
    for n in range(2, max_w + 1):
        more = cut(_longer(docs, n, wordset, grams))
        out = out.unionByName(more.select("pair", F.lit(n).alias("n"), "gram", "cnt"))
        if n < max_w:
            for pair, g in often(more):
                grams.setdefault(pair, set()).add(tuple(wordset[pair][w] for w in g.split(" ")))
    return out
