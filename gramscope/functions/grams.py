"""n-grams of bytes, characters and words: as DataFrame expressions, and counted in Arrow kernels.

A byte gram of order n has the key ``n << 56 | bytes`` (big-endian, order up to 7), so keys sort by order, then bytes;
its readable form is upper-case hex.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

CHUNK = 1 << 20


def _all_orders(length: Column, max_n: int, piece) -> Column:
    """Array of structs (n, gram) over all orders; the condition is needed as sequence(1, 0) would count down."""
    orders = F.sequence(F.lit(1), F.lit(max_n))
    none = F.array().cast("array<struct<n:int,gram:string>>")
    at = lambda n: F.transform(F.sequence(F.lit(1), length - n + 1), lambda i: F.struct(n.alias("n"), piece(i, n).alias("gram")))
    return F.flatten(F.transform(orders, lambda n: F.when(length >= n, at(n)).otherwise(none)))


def byte_grams(df: DataFrame, id_cols: list[str], col: str = "bytes", max_n: int = 4) -> DataFrame:
    """(ids, n, gram) of every byte gram, by expressions alone; one hex string is cut instead of many byte arrays."""
    digits = df.select(*id_cols, F.hex(col).alias("__hex"))
    grams = _all_orders((F.length("__hex") / 2).cast("int"), max_n, lambda i, n: F.substring(F.col("__hex"), 2 * i - 1, 2 * n))
    return digits.select(*id_cols, F.inline(grams))


def char_grams(df: DataFrame, id_cols: list[str], col: str = "text", max_n: int = 4) -> DataFrame:
    """(ids, n, gram) of every character gram."""
    text = df.select(*id_cols, F.col(col).alias("__text"))
    return text.select(*id_cols, F.inline(_all_orders(F.length("__text"), max_n, lambda i, n: F.substring(F.col("__text"), i, n))))


def words(text: Column) -> Column:
    """Words between the four ASCII blanks; engines agree on these."""
    return F.filter(F.split(text, "[ \t\r\n]+"), lambda w: w != "")


def word_grams(df: DataFrame, id_cols: list[str], col: str = "text", max_n: int = 3) -> DataFrame:
    """(ids, n, gram) of every word gram, words joined by one blank."""
    split = df.select(*id_cols, words(F.col(col)).alias("__words"))
    return split.select(*id_cols, F.inline(_all_orders(F.size("__words"), max_n, lambda i, n: F.array_join(F.slice("__words", i, n), " "))))


def key_order(key: Column) -> Column:
    return F.shiftright(key, 56).cast("int")


def key_hex(key: Column) -> Column:
    """Upper-case hex of the bytes of a gram key."""
    n = key_order(key)
    return F.substring(F.lpad(F.hex(key.bitwiseAND(F.lit((1 << 56) - 1))), 14, "0"), 15 - 2 * n, 2 * n)


# --- kernels


def gram_keys(data: np.ndarray, max_n: int, end: np.ndarray | None = None) -> list[np.ndarray]:
    """Per order the keys of the grams at all positions; with ``end`` (last position of the text each byte is in) grams stay inside."""
    n, out = len(data), []
    wide = data.astype(np.int64)
    key = np.zeros(n, np.int64)
    for order in range(1, max_n + 1):
        if order > n:
            break
        key = (key[: n - order + 1] << 8) | wide[order - 1 :]
        kept = key if end is None else key[np.arange(len(key)) + order <= end[: len(key)]]
        out.append(kept | np.int64(order << 56))
    return out


def counted(data: np.ndarray, max_n: int, end: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct gram keys, ascending, and their counts; orders are sorted one by one, as they sort apart."""
    parts = [np.unique(k, return_counts=True) for k in gram_keys(data, max_n, end)]
    if not parts:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.concatenate([k for k, _ in parts]), np.concatenate([c for _, c in parts])


def merged(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    keys, at = np.unique(np.concatenate([k for k, _ in parts]), return_inverse=True)
    return keys, np.bincount(at, weights=np.concatenate([c for _, c in parts]), minlength=len(keys)).astype(np.int64)


def byte_gram_counts(df: DataFrame, key: str = "pair", col: str = "bytes", max_n: int = 4) -> DataFrame:
    """(key, gram_key, cnt): counts per value of a string column. Tasks emit what they have counted chunk by chunk."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            groups = batch.column(0)
            for value in groups.unique().to_pylist():
                mask = groups.is_null() if value is None else pa.compute.equal(groups, value)
                held, size, parts = [], 0, []
                texts = [t for t in batch.column(1).filter(mask).to_pylist() if t]
                for i, t in enumerate(texts):
                    held.append(t)
                    size += len(t)
                    if size >= CHUNK or i == len(texts) - 1:
                        end = np.repeat(np.cumsum([len(h) for h in held]), [len(h) for h in held])
                        parts.append(counted(np.frombuffer(b"".join(held), np.uint8), max_n, end))
                        held, size = [], 0
                if parts:
                    keys, counts = merged(parts)
                    yield pa.RecordBatch.from_arrays([pa.array([value] * len(keys), pa.string()), pa.array(keys), pa.array(counts)], [key, "gram_key", "cnt"])

    import pyarrow.compute  # noqa: F401

    partial = df.select(F.col(key).cast("string"), F.col(col).cast("binary")).mapInArrow(kernel, f"{key} string, gram_key long, cnt long")
    return partial.groupBy(key, "gram_key").agg(F.sum("cnt").alias("cnt"))


def text_words(text: str) -> list[str]:
    """The words of a text, as :func:`words` splits it."""
    return [w for w in text.translate(_BLANKS).split(" ") if w]


_BLANKS = str.maketrans("\t\r\n", "   ")


def word_counter(text: str, max_n: int) -> list[Counter[str]]:
    """Counts of the word grams of each order."""
    w = text_words(text)
    return [Counter(w), *(Counter(map(" ".join, zip(*(w[i:] for i in range(n))))) for n in range(2, max_n + 1))]


def char_counter(text: str, max_n: int) -> list[Counter[str]]:
    """Counts of the character grams of each order."""
    return [Counter(map("".join, zip(*(text[i:] for i in range(n))))) for n in range(1, max_n + 1)]


def top_grams(counters: list[Counter[str]], keep: int) -> tuple[list[str], np.ndarray, np.ndarray]:
    """The ``keep`` most frequent grams of all orders, their counts and orders; ties by order, then by code points, which is the
    order of UTF-8 bytes. Only the grams of a count that is needed are sorted."""
    by: dict[int, list[list[str]]] = {}
    for i, counter in enumerate(counters):
        for g, c in counter.items():
            by.setdefault(c, [[] for _ in counters])[i].append(g)
    grams, counts, orders = [], [], []
    for c in sorted(by, reverse=True):
        for i, same in enumerate(by[c]):
            some = sorted(same)[: keep - len(grams)]
            grams += some
            counts += [c] * len(some)
            orders += [i] * len(some)
        if len(grams) >= keep:
            break
    return grams, np.array(counts, float), np.array(orders, np.int64)
