"""Benchmark decontamination by a prefix-filtered set join.

A benchmark item is the set of its token shingles. A document is contaminated by an item if some window of the
document, as long as the item, holds at least ``threshold`` of these shingles. Shingles are ordered by how rare
they are in the corpus; an item whose ``o = ceil(threshold * n)`` of ``n`` shingles must be there can't match
without one of its ``n - o + 1`` rarest, so only these are probed. Of what is probed two bounds discard pairs before they
are verified: the document must be long enough, and where the rarest shingle that it shares with the item stands in the order,
some window of the item's length must hold enough shingles of items that come no earlier. The documents are never shuffled: the probed
shingles of the items travel to them, in passes of at most ``max_shingles`` each, so memory doesn't grow with
the benchmark.

Defined results: items or documents that are null, or without tokens, match nothing. Items shorter than
``k`` tokens count as one shingle of their own length. Repeated items each get their own rows; repeated documents
too. Rows without a doc_id appear with a null doc_id. Extra columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Rolling, chunks, id_and_text, read, token_hashes, tokens

K, THRESHOLD, MAX_SHINGLES = 5, 0.8, 2_000_000
SCHEMA = "doc_id long, item_id long, containment double, start_token int"


class Items:
    """The shingles of some items; ``owner`` lists for each distinct (width, hash) the items that have it."""

    def __init__(self, rows: list[tuple[int, str]], k: int):
        self.ids, self.width, self.length, self.sets = [], [], [], []
        for item, text in rows:
            hashes = token_hashes([text])[0]
            if len(hashes):
                w = min(k, len(hashes))
                self.ids.append(item)
                self.width.append(w)
                self.sets.append(np.unique(Rolling(hashes).windows(w)))
                self.length.append(len(hashes) - w + 1)
        self.widths = sorted(set(self.width))
        self.table = {w: np.unique(np.concatenate([s for s, x in zip(self.sets, self.width) if x == w])) for w in self.widths}
        self.place: dict[int, np.ndarray] = {}

    def prefixes(self, df: dict[tuple[int, int], int], threshold: float) -> dict[int, dict[int, list[int]]]:
        """width -> hash -> items of which it is in the necessary prefix; sets ``place``, the order of all shingles by rarity."""
        for w, t in self.table.items():
            count = np.array([df.get((w, h), 0) for h in t.tolist()], np.int64)
            self.place[w] = np.empty(len(t), np.int64)
            self.place[w][np.lexsort((t, count))] = np.arange(len(t))
        out: dict[int, dict[int, list[int]]] = {w: {} for w in self.widths}
        for i, (s, w) in enumerate(zip(self.sets, self.width)):
            need = math.ceil(threshold * len(s) - 1e-9)
            order = np.argsort(self.place[w][np.searchsorted(self.table[w], s)])
            for h in s[order[: len(s) - need + 1]].tolist():
                out[w].setdefault(h, []).append(i)
        return out


def found(hashes: np.ndarray, table: np.ndarray, bits: np.ndarray) -> np.ndarray:
    """Positions whose hash is in the sorted table; a bitmap of low bits rejects nearly all first."""
    at = np.flatnonzero(bits[(hashes & np.uint64(len(bits) - 1)).astype(np.int64)])
    j = np.minimum(np.searchsorted(table, hashes[at]), len(table) - 1)
    return at[table[j] == hashes[at]]


def bitmap(table: np.ndarray) -> np.ndarray:
    bits = np.zeros(1 << max(16, (len(table) * 32).bit_length()), bool)
    bits[(table & np.uint64(len(bits) - 1)).astype(np.int64)] = True
    return bits


def _batches(batch: pa.RecordBatch) -> Iterator[tuple[slice, Rolling, np.ndarray]]:
    """Chunks of documents: rows, rolling hashes over their tokens in one array, where each document begins in it."""
    texts = batch.column(1).to_pylist()
    for part in chunks(texts, [len(t or "") for t in texts]):
        hashes, start = token_hashes(texts[part])
        yield part, Rolling(hashes), start


def _inside(start: np.ndarray, width: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """For each window start the document it is in, and whether the window ends in it too."""
    doc = np.repeat(np.arange(len(start) - 1), np.diff(start))[:n]
    return doc, np.arange(n) + width <= start[1:][doc]


def _frequencies(table: dict[int, np.ndarray]):
    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = {w: bitmap(t) for w, t in table.items()}
        total = {w: np.zeros(len(t), np.int64) for w, t in table.items()}
        for batch in batches:
            for _, roll, start in _batches(batch):
                for w, t in table.items():
                    h = roll.windows(w)
                    if len(h):
                        doc, ok = _inside(start, w, len(h))
                        at = found(h, t, bits[w])
                        at = at[ok[at]]
                        j = np.searchsorted(t, h[at])
                        pair = np.unique(doc[at].astype(np.int64) * len(t) + j)
                        total[w] += np.bincount(pair % len(t), minlength=len(t))
        for w, c in total.items():
            hit = np.flatnonzero(c)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(hit), w, np.int32)), pa.array(table[w][hit].view(np.int64)), pa.array(c[hit])], ["w", "h", "c"])

    return kernel


def best_window(positions: np.ndarray, hashes: np.ndarray, length: int) -> tuple[int, int]:
    """Most distinct hashes in a window of ``length`` starts, and the first start that has them."""
    best, where, lo, count = 0, 0, 0, {}
    for hi in range(len(positions)):
        count[hashes[hi]] = count.get(hashes[hi], 0) + 1
        while positions[hi] - positions[lo] >= length:
            count[hashes[lo]] -= 1
            if not count[hashes[lo]]:
                del count[hashes[lo]]
            lo += 1
        if len(count) > best:
            best, where = len(count), int(positions[lo])
    return best, where


def most_in_window(positions: np.ndarray, length: int) -> int:
    """How many of the ascending positions one window of ``length`` can hold."""
    return int((np.searchsorted(positions, positions + length) - np.arange(len(positions))).max()) if len(positions) else 0


def _matches(items: Items, prefix: dict[int, dict[int, list[int]]], threshold: float, counts: dict[str, int] | None = None):
    """Yields per batch a list of (row, item index, containment, start token). counts: gets how many pairs each step met."""
    counts = {} if counts is None else counts
    probe = {w: np.array(sorted(p), np.uint64) for w, p in prefix.items()}
    probe_bits = {w: bitmap(t) for w, t in probe.items()}
    full_bits = {w: bitmap(t) for w, t in items.table.items()}
    need = [math.ceil(threshold * len(s) - 1e-9) for s in items.sets]

    def of(batch: pa.RecordBatch) -> list[tuple[int, int, float, int]]:
        out = []
        for part, roll, start in _batches(batch):
            for w in items.widths:
                h = roll.windows(w)
                if not len(h):
                    continue
                doc, ok = _inside(start, w, len(h))
                at = found(h, probe[w], probe_bits[w])
                at = at[ok[at]]
                place = items.place[w]
                first: dict[tuple[int, int], int] = {}
                for d, x, p in zip(doc[at].tolist(), h[at].tolist(), place[np.searchsorted(items.table[w], h[at])].tolist()):
                    for i in prefix[w][x]:
                        first[d, i] = min(p, first.get((d, i), p))
                inside: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
                for (d, i), p in sorted(first.items()):
                    n = len(items.sets[i])
                    counts["candidates"] = counts.get("candidates", 0) + 1
                    if start[d + 1] - start[d] - w + 1 < need[i]:  # length bound: the document has too few shingles
                        counts["short"] = counts.get("short", 0) + 1
                        continue
                    if d not in inside:
                        here = h[start[d] : start[d + 1] - w + 1]
                        pos = found(here, items.table[w], full_bits[w])
                        inside[d] = pos, here[pos], place[np.searchsorted(items.table[w], here[pos])]
                    pos, own, order = inside[d]
                    # positional bound: what the item shares comes no earlier in the order than the first that was met
                    if most_in_window(pos[order >= p], items.length[i]) < need[i]:
                        counts["position"] = counts.get("position", 0) + 1
                        continue
                    counts["verified"] = counts.get("verified", 0) + 1
                    mine = np.isin(own, items.sets[i])
                    best, where = best_window(pos[mine], own[mine].tolist(), items.length[i])
                    if best >= need[i]:
                        out.append((part.start + d, i, best / n, where))
        return out

    return of


def passes(benchmark: DataFrame, k: int, max_shingles: int) -> Iterator[Items]:
    """The benchmark in pieces whose shingles fit the bound; one piece for any usual benchmark."""
    rows, size = [], 0
    for item, text in benchmark.select(F.col("item_id").cast("long"), F.col("text").cast("string")).orderBy("item_id", "text").toLocalIterator():
        n = len(tokens(text))
        if rows and size + n > max_shingles:
            yield Items(rows, k)
            rows, size = [], 0
        rows.append((item, text))
        size += n
    if rows:
        yield Items(rows, k)


def rarity(docs: DataFrame, items: Items) -> dict[tuple[int, int], int]:
    """In how many documents each shingle of the items occurs."""
    if not items.widths:
        return {}
    counts = docs.mapInArrow(_frequencies(items.table), "w int, h long, c long").groupBy("w", "h").agg(F.sum("c").alias("c"))
    return {(w, h % (1 << 64)): c for w, h, c in counts.collect()}


def contaminated(docs: DataFrame, benchmark: DataFrame, k: int = K, threshold: float = THRESHOLD, max_shingles: int = MAX_SHINGLES) -> DataFrame:
    """All (doc_id, item_id) with the containment of the best window and the token at which it starts."""
    docs, out = id_and_text(docs), None
    for items in passes(benchmark, k, max_shingles):
        of_args = items, items.prefixes(rarity(docs, items), threshold), threshold

        def kernel(batches: Iterator[pa.RecordBatch], args=of_args) -> Iterator[pa.RecordBatch]:
            of, own = _matches(*args), args[0].ids
            for batch in batches:
                hits = of(batch)
                ids = batch.column(0).to_pylist()
                yield pa.RecordBatch.from_arrays(
                    [pa.array([ids[r] for r, *_ in hits], pa.int64()), pa.array([own[i] for _, i, *_ in hits], pa.int64()), pa.array([round(c, 6) for _, _, c, _ in hits], pa.float64()), pa.array([s for *_, s in hits], pa.int32())],
                    ["doc_id", "item_id", "containment", "start_token"],
                )

        part = docs.mapInArrow(kernel, SCHEMA)
        out = part if out is None else out.unionByName(part)
    return out if out is not None else docs.sparkSession.createDataFrame([], SCHEMA)


def without_contaminated(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", k: int = K, threshold: float = THRESHOLD, max_shingles: int = MAX_SHINGLES) -> DataFrame:
    """The rows of docs whose text matches no item, with all their columns; rows with a null text stay."""
    for items in passes(benchmark, k, max_shingles):
        if items.widths:
            docs = docs.where(~_is_hit(docs, items, text_col, threshold))
    return docs


def _is_hit(docs: DataFrame, items: Items, text_col: str, threshold: float) -> Column:
    prefix = items.prefixes(rarity(docs.select(F.lit(None).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")), items), threshold)
    state: dict = {}

    def hit(texts: pa.Array) -> pa.Array:
        if not state:
            state["of"] = _matches(items, prefix, threshold)
        batch = pa.RecordBatch.from_arrays([pa.nulls(len(texts), pa.int64()), texts], ["doc_id", "text"])
        flags = np.zeros(len(texts), bool)
        flags[[r for r, *_ in state["of"](batch)]] = True
        return pa.array(flags)

    return F.arrow_udf(hit, "boolean")(F.col(text_col).cast("string"))


def op1_decontamination(spark, sf_dir: str) -> DataFrame:
    return contaminated(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))


#: Items of fewer than K tokens don't occur in the table; the library handles them, this SQL doesn't.
SQL = f"""
WITH d AS (SELECT doc_id, list_filter(list_transform(regexp_split_to_array(text, '\\s+'), lambda w: regexp_replace(lower(w), '[[:punct:]]', '', 'g')), lambda w: w <> '') AS t FROM documents),
b AS (SELECT item_id, list_filter(list_transform(regexp_split_to_array(text, '\\s+'), lambda w: regexp_replace(lower(w), '[[:punct:]]', '', 'g')), lambda w: w <> '') AS t FROM benchmark),
bs AS (SELECT item_id, len(t) - {K - 1} AS span, unnest(list_transform(range(1, len(t) - {K - 2}), lambda i: array_to_string(t[i:i+{K - 1}], ' '))) AS s FROM b),
bn AS (SELECT item_id, any_value(span) AS span, count(DISTINCT s) AS n FROM bs GROUP BY item_id),
bd AS (SELECT DISTINCT item_id, s FROM bs),
ds AS (SELECT doc_id, unnest(range(0, len(t) - {K - 1})) AS p, unnest(list_transform(range(1, len(t) - {K - 2}), lambda i: array_to_string(t[i:i+{K - 1}], ' '))) AS s FROM d),
m AS (SELECT doc_id, item_id, p, s, n, span FROM ds JOIN bd USING (s) JOIN bn USING (item_id)),
w AS (SELECT a.doc_id, a.item_id, a.p, any_value(a.n) AS n, count(DISTINCT c.s) AS hits
      FROM m a JOIN m c ON a.doc_id = c.doc_id AND a.item_id = c.item_id AND c.p >= a.p AND c.p < a.p + a.span GROUP BY 1, 2, 3),
r AS (SELECT doc_id, item_id, hits, n, p, row_number() OVER (PARTITION BY doc_id, item_id ORDER BY hits DESC, p) AS k FROM w)
SELECT doc_id, item_id, round(hits / n, 6) AS containment, p::INTEGER AS start_token FROM r WHERE k = 1 AND hits >= ceil({THRESHOLD} * n - 1e-9)
"""
