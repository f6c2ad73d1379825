"""Token counts by a map-side lookup in two tiers.

The first tier is a table of token counts of frequent pieces (pre-tokens), small enough to travel to every worker: its
size is a parameter and doesn't follow the data. The second tier is a cache of each worker for all other pieces, filled by
encoding them. No piece is ever shuffled, neither here nor to find out which are frequent: each task counts the pieces of its texts
in a summary of bounded size, and only these summaries are merged, as one packed value each, in a tree of tasks. The driver gets one.
What the first tier holds changes the time, never a count.

Defined results: a null text has the count null, an empty one 0. Repeated rows each get their row; a null doc_id
stays null. Extra columns are ignored.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import CACHE, PATTERN, VOCABULARY, Transducer, encoder, finder
from .common import id_and_text, read

TABLE, SUMMARY = 65_536, 8_192
LONGEST = 64


def packed(counts: list[tuple[str, int]]) -> bytes:
    return zlib.compress("\0".join(f"{n}\1{p}" for p, n in counts).encode("utf-8", "surrogatepass"), 1)


def unpacked(data: bytes) -> dict[str, int]:
    text = zlib.decompress(data).decode("utf-8", "surrogatepass")
    return {p: int(n) for n, _, p in (x.partition("\1") for x in text.split("\0"))} if text else {}


def shortened(counts: Counter[str], size: int) -> Counter[str]:
    """The most frequent pieces of a summary, half as many as it may hold."""
    return Counter(dict(counts.most_common(size)))


def _summary(size: int, pattern: str):
    """One summary of the pieces of all texts of a task; it holds at most 8 x size pieces at any time."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: Counter[str] = Counter()
        find = finder(pattern)
        for batch in batches:
            for text in batch.column(0).to_pylist():
                if text:
                    counts.update(find(text))
                    if len(counts) > 8 * size:
                        counts = shortened(counts, 4 * size)
        top = [(p, n) for p, n in counts.most_common(size) if len(p) < LONGEST and "\0" not in p and "\1" not in p]
        yield pa.RecordBatch.from_arrays([pa.array([packed(top)])], ["summary"])

    return kernel


def _merged(size: int):
    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: Counter[str] = Counter()
        for batch in batches:
            for data in batch.column(0).to_pylist():
                counts.update(unpacked(data))
                if len(counts) > 8 * size:
                    counts = shortened(counts, 4 * size)
        yield pa.RecordBatch.from_arrays([pa.array([packed(counts.most_common(size))])], ["summary"])

    return kernel


def frequent_pieces(docs: DataFrame, size: int = TABLE, summary: int = SUMMARY, pattern: str = PATTERN) -> list[str]:
    """Up to ``size`` of the most frequent pieces, from the merged summaries of all tasks."""
    out = docs.select("text").mapInArrow(_summary(summary, pattern), "summary binary")
    tasks = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    while True:
        out = out.repartition(tasks).mapInArrow(_merged(size), "summary binary")
        if tasks == 1:
            return list(unpacked(out.first()["summary"]))
        tasks = math.isqrt(tasks) if tasks > 16 else 1


class Counts(dict):
    """Piece -> number of tokens: the table first, then what this worker has met."""

    def __init__(self, table: dict[str, int], transducer: Transducer, limit: int = CACHE):
        super().__init__(table)
        self.table, self.limit, self.transducer = table, limit, transducer

    def __missing__(self, piece: str) -> int:
        n = self[piece] = len(self.transducer.encode(piece.encode("utf-8", "surrogatepass")))
        return n

    def trim(self) -> None:
        if len(self) > self.limit + len(self.table):
            self.clear()
            self.update(self.table)


_WORKER: dict[tuple, Counts] = {}


def token_counts(docs: DataFrame, vocabulary: str = VOCABULARY, pattern: str = PATTERN, size: int = TABLE) -> DataFrame:
    """(doc_id, n_tokens) of every document."""
    docs = id_and_text(docs)
    coder = encoder(vocabulary, pattern).transducer
    table = {p: len(coder.encode(p.encode("utf-8", "surrogatepass"))) for p in frequent_pieces(docs, size, pattern=pattern)}
    shared = docs.sparkSession.sparkContext.broadcast(table)
    key = hash(frozenset(table.items())), vocabulary, pattern

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, find = _WORKER.get(key), finder(pattern)
        if counts is None:  # one at a time, kept for the tasks to come
            _WORKER.clear()
            counts = _WORKER[key] = Counts(shared.value, encoder(vocabulary, pattern).transducer)
        for batch in batches:
            out = []
            for t in batch.column(1).to_pylist():
                counts.trim()
                out.append(None if t is None else sum(map(counts.__getitem__, find(t))))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.int64())], ["doc_id", "n_tokens"])

    return docs.mapInArrow(kernel, "doc_id long, n_tokens long")


def op4_token_counts(spark, sf_dir: str) -> DataFrame:
    return token_counts(read(spark, sf_dir, "documents"))
