"""Near-duplicate groups by SimHash, searched with a generalised pigeonhole index.

Each document has two 64-bit fingerprints, of its set of tokens and of its set of token pairs. Two documents are
near duplicates if the first differ in at most ``radius`` bits and the second, an independent check, in at most
``check_radius``. The search is exact for this definition: no candidate is dropped and there is no cap.

The bits are grouped into parts so that correlated bits share one. With thresholds t_i (-1 leaves a part out) such
that sum(t_i + 1) = radius + 1, any pair within the radius is within t_i in some part. How many pairs are within t
in a part follows exactly from the histogram of its values, by an XOR autocorrelation (Walsh-Hadamard); dynamic
programming then picks the thresholds with the least cost of probe rows and candidates. Probes are the values
around a code, up to half of t_i on either side, so that close values meet at a shared one. Documents with equal
fingerprints are one code throughout, so that thousands of copies cost one row.

Groups are the connected components over the verified pairs; the smallest doc_id stays.

Defined results: null texts and texts without tokens belong to no group, nor do rows with a null doc_id. Rows that
repeat a doc_id count once if their fingerprints are equal; under different ones they are documents of their own, each with
its result row. In :func:`without_near_duplicates` rows with null doc_id or text stay; of rows that repeat a doc_id and
a fingerprint one stays, of those whose texts differ each that leads its group or is in none.
Ties: the smallest doc_id leads, of its texts the one with the smallest fingerprint. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import chunks, cut, id_and_text, mix, read, token_hashes

RADIUS, CHECK_RADIUS = 11, 18
PARTS = (3, 4)
#: Cost of a probe row that goes through the shuffle, in candidate comparisons of the block kernel (about 3 us against 3 ns).
ROW_COST = 1000.0
#: Rows of a block of comparisons.
SIDE = 512
CODES = "doc_id long, f1 long, f2 long"


def _signs(hashes: np.ndarray) -> np.ndarray:
    return np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1)


def _fold(hashes: np.ndarray, docs: np.ndarray, n: int) -> np.ndarray:
    """SimHash of the set of hashes of each document 0..n-1; a tie of a bit gives 0."""
    order = np.lexsort((hashes, docs))
    hashes, docs = hashes[order], docs[order]
    if len(hashes) > 1:
        new = np.concatenate([[True], (hashes[1:] != hashes[:-1]) | (docs[1:] != docs[:-1])])
        hashes, docs = hashes[new], docs[new]
    out = np.zeros(n, np.uint64)
    if len(docs):
        first = np.flatnonzero(np.concatenate([[True], docs[1:] != docs[:-1]]))
        ones = np.add.reduceat(_signs(hashes), first, axis=0, dtype=np.int32)
        size = np.diff(np.concatenate([first, [len(docs)]]))
        out[docs[first]] = np.packbits(2 * ones > size[:, None], axis=1).view(np.uint64).ravel()
    return out


def _codes(texts: list[str | None]) -> Iterator[tuple[slice, np.ndarray, np.ndarray, np.ndarray]]:
    """Chunks of texts: which rows they are, their two fingerprints, and whether they have tokens at all."""
    for part in chunks(texts, [len(t or "") for t in texts]):
        h, start = token_hashes(texts[part])
        size = np.diff(start)
        n = len(size)
        doc = np.repeat(np.arange(n), size)
        one = _fold(h, doc, n)
        same = doc[1:] == doc[:-1]
        two = _fold(mix(h[:-1] * np.uint64(3) + h[1:])[same], doc[1:][same], n)
        yield part, one.view(np.int64), np.where(size == 1, one, two).view(np.int64), size > 0


def _fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        ids = batch.column(0).to_numpy(zero_copy_only=False)
        for part, one, two, some in _codes(batch.column(1).to_pylist()):
            yield pa.RecordBatch.from_arrays([pa.array(ids[part][some].astype(np.int64)), pa.array(one[some]), pa.array(two[some])], ["doc_id", "f1", "f2"])


def _of_text(texts: pa.Array) -> pa.Array:
    """Both fingerprints as [f1, f2]; null without tokens."""
    out = [pa.ListArray.from_arrays(np.arange(len(one) + 1, dtype=np.int32) * 2, np.stack([one, two], axis=1).ravel(), mask=pa.array(~some)) for _, one, two, some in _codes(texts.to_pylist())]
    return pa.concat_arrays(out) if out else pa.array([], pa.list_(pa.int64()))


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, f1, f2) of the documents that have tokens."""
    return id_and_text(docs).where("doc_id IS NOT NULL AND text IS NOT NULL").mapInArrow(_fingerprints, CODES)


# --- parts and thresholds


def _bits(codes: np.ndarray) -> np.ndarray:
    """Bit b of each code in column b."""
    return (codes[:, None] >> np.arange(64, dtype=np.uint64)).astype(np.uint8) & 1


def _moments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total, n = np.zeros((64, 64)), 0
    for batch in batches:
        codes = batch.column(0).to_numpy().view(np.uint64)
        for i in range(0, len(codes), 1 << 16):
            b = _bits(codes[i : i + (1 << 16)]).astype(np.float32)
            total += b.T @ b
            n += len(b)
    yield pa.RecordBatch.from_arrays([pa.array([n]), pa.array([total.ravel().tolist()], pa.list_(pa.float64()))], ["n", "m"])


def correlations(codes: DataFrame) -> tuple[int, np.ndarray]:
    """How many codes there are, and how strongly the bits of f1 correlate over all of them."""
    rows = codes.select("f1").mapInArrow(_moments, "n long, m array<double>")
    parts = rows.select("n", F.posexplode("m").alias("i", "v")).groupBy("i").agg(F.sum("n").alias("n"), F.sum("v").alias("v")).collect()
    n, m = 0, np.zeros(64 * 64)
    for r in parts:
        n, m[r["i"]] = r["n"], r["v"]
    if not n:
        return 0, np.eye(64)
    m = m.reshape(64, 64) / n
    mean = np.diag(m)
    sd = np.sqrt(np.maximum(mean * (1 - mean), 1e-12))
    return n, (m - np.outer(mean, mean)) / np.outer(sd, sd)


def grouped_bits(corr: np.ndarray, parts: int) -> list[list[int]]:
    """Bits by part, sizes as equal as can be: each part grows by the free bit that correlates most with it."""
    strength, free, out = np.abs(corr) - np.eye(len(corr)), set(range(len(corr))), []
    for p in range(parts):
        size = (len(corr) + p) // parts
        seed = max(sorted(free), key=lambda b: strength[b, sorted(free)].sum())
        part = [seed]
        free.remove(seed)
        while len(part) < size:
            b = max(sorted(free), key=lambda b: strength[b, part].sum())
            part.append(b)
            free.remove(b)
        out.append(sorted(part))
    return out


def pairs_within(histogram: np.ndarray) -> np.ndarray:
    """Pairs at each distance 0..w between the values counted in a histogram over w bits, self pairs included, ordered."""
    a = histogram.astype(np.float64).copy()
    w, h = len(a).bit_length() - 1, 1
    for _ in range(2):
        h = 1
        while h < len(a):
            a = a.reshape(-1, 2, h)
            a = np.stack([a[:, 0] + a[:, 1], a[:, 0] - a[:, 1]], axis=1).reshape(-1)
            h *= 2
        if _ == 0:
            a = a * a
    a /= len(a)
    return np.bincount(np.bitwise_count(np.arange(len(a), dtype=np.uint32)), weights=np.maximum(a, 0), minlength=w + 1)


def ball(width: int, radius: int) -> int:
    return sum(comb(width, r) for r in range(radius + 1))


def allocate(n: int, widths: list[int], within: list[np.ndarray], radius: int) -> list[int]:
    """Thresholds t_i >= -1 with sum(t_i + 1) = radius + 1 and the least cost of probes and candidates."""
    best: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
    for w, pairs in zip(widths, within):
        step: dict[int, tuple[float, list[int]]] = {}
        for spent, (cost, chosen) in best.items():
            for t in range(-1, min(w, radius - spent) + 1):
                c = cost if t < 0 else cost + n * ball(w, (t + 1) // 2) * ROW_COST + pairs[: t + 1].sum() / 2
                if spent + t + 1 not in step or c < step[spent + t + 1][0]:
                    step[spent + t + 1] = c, [*chosen, t]
        best = step
    return best[radius + 1][1]


def plan(codes: DataFrame, radius: int) -> list[tuple[list[int], int]]:
    """Parts and their thresholds. How many parts there are follows from the cost for evenly spread codes."""
    n, corr = correlations(codes)

    def even(parts: int) -> float:
        widths = [(64 + p) // parts for p in range(parts)]
        within = [np.array([n * n * comb(w, r) / 2.0**w for r in range(w + 1)]) for w in widths]
        t = allocate(n, widths, within, radius)
        return sum(n * ball(w, (x + 1) // 2) * ROW_COST + p[: x + 1].sum() / 2 for w, x, p in zip(widths, t, within) if x >= 0)

    parts = grouped_bits(corr, min(PARTS, key=even))
    value = lambda bits: sum((F.shiftright(F.col("f1"), b).bitwiseAND(1) * (1 << j) for j, b in enumerate(bits)), F.lit(0))
    both = codes.select(F.explode(F.array(*[F.struct(F.lit(p).alias("p"), value(bits).cast("int").alias("v")) for p, bits in enumerate(parts)])).alias("x"))
    within = []
    counts = [np.zeros(1 << len(bits)) for bits in parts]
    for r in both.groupBy("x.p", "x.v").count().toLocalIterator():
        counts[r["p"]][r["v"]] = r["count"]
    within = [pairs_within(c) for c in counts]
    return list(zip(parts, allocate(n, [len(b) for b in parts], within, radius)))


# --- probing and verification


def masks(width: int, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """All masks over width bits with up to radius bits set, and how many each sets."""
    out = [sum(1 << b for b in c) for r in range(radius + 1) for c in combinations(range(width), r)]
    out = np.array(out, np.uint64)
    return out, np.bitwise_count(out).astype(np.int8)


def _probes(parts: list[tuple[list[int], int]]):
    tables = [(p, np.array(bits, np.uint64), *masks(len(bits), (t + 1) // 2)) for p, (bits, t) in enumerate(parts) if t >= 0]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start in range(0, batch.num_rows, 4096):
                ids, f1, f2 = (batch.column(c).to_numpy()[start : start + 4096] for c in range(3))
                codes = f1.view(np.uint64)
                for p, bits, flips, far in tables:
                    own = np.zeros(len(codes), np.uint64)
                    for j, b in enumerate(bits):
                        own |= ((codes >> b) & np.uint64(1)) << np.uint64(j)
                    keys = (own[:, None] ^ flips[None, :]) | np.uint64(p << 32)
                    k = len(flips)
                    yield pa.RecordBatch.from_arrays([pa.array(keys.ravel().view(np.int64)), pa.array(np.tile(far, len(codes))), pa.array(np.repeat(ids, k)), pa.array(np.repeat(f1, k)), pa.array(np.repeat(f2, k))], ["key", "far", "doc_id", "f1", "f2"])

    return kernel


def _forest(pairs: np.ndarray) -> np.ndarray:
    """As few pairs that connect what the given ones connect: each document with the smallest of its component."""
    nodes, at = np.unique(pairs, return_inverse=True)
    a, b = at.reshape(-1, 2).T
    label = np.arange(len(nodes))
    while True:
        least = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, a, least)
        np.minimum.at(new, b, least)
        np.minimum.at(new, label[a], least)
        np.minimum.at(new, label[b], least)
        new = new[new]
        if np.array_equal(new, label):
            break
        label = new
    hung = label != np.arange(len(nodes))
    return np.stack([nodes[label[hung]], nodes[hung]], axis=1)


def _verify(parts: list[tuple[list[int], int]], radius: int, check_radius: int, block: int = 1 << 19, forest: bool = False):
    limit, reduced = np.array([t for _, t in parts], np.int64), _forest if forest else lambda pairs: np.unique(pairs, axis=0)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        table = pa.Table.from_batches(held)
        key, far, ids, f1, f2 = (table.column(c).to_numpy() for c in range(5))
        del held, table
        order = np.lexsort((far, key))
        key, far, ids, f1, f2 = key[order], far[order].astype(np.int64), ids[order], f1[order].view(np.uint64), f2[order].view(np.uint64)
        # rows of a key stand in order of their distance r; a row meets those after it up to distance t - r
        reach = limit[key >> 32] - far
        upto = np.searchsorted(key * 64 + far, key * 64 + np.minimum(reach, 63), side="right")
        out: list[np.ndarray] = []

        def check(i: np.ndarray, j: np.ndarray) -> None:
            near = np.bitwise_count(f2[i] ^ f2[j]) <= check_radius
            i, j = ids[i[near]], ids[j[near]]
            out.append(np.stack([np.minimum(i, j), np.maximum(i, j)], axis=1))
            if len(out) > 256:
                out[:] = [reduced(np.concatenate(out))]

        # stretches of rows with the same reach in the same key are compared as blocks, row against all it may meet
        edge = np.flatnonzero(np.concatenate([[True], (key[1:] != key[:-1]) | (far[1:] != far[:-1])]))
        for s, e in zip(edge.tolist(), [*edge[1:].tolist(), len(key)]):
            end = int(upto[s])
            if end <= s + 1:
                continue
            for a in range(s, e, SIDE):
                b = min(a + SIDE, e)
                wide = max(1, block // (b - a))
                for c in range(a + 1, end, wide):
                    d = min(c + wide, end)
                    i, j = np.nonzero(np.bitwise_count(f1[a:b, None] ^ f1[None, c:d]) <= radius)
                    i, j = i + a, j + c
                    if c < b:  # each pair once
                        later = j > i
                        i, j = i[later], j[later]
                    if len(i):
                        check(i, j)
        if out:
            got = np.concatenate(out)
            got = reduced(got[got[:, 0] != got[:, 1]])
            yield pa.RecordBatch.from_arrays([pa.array(got[:, 0]), pa.array(got[:, 1])], ["u", "v"])

    return kernel


def documents(prints: DataFrame) -> DataFrame:
    """(node, doc_id, nth, f1, f2) of the distinct fingerprints of each doc_id: the first has the doc_id itself as its node,
    which nearly all do; further ones, of other texts under the same doc_id, a hash."""
    each = prints.groupBy("doc_id").agg(F.sort_array(F.collect_set(F.struct("f1", "f2"))).alias("codes"))
    rows = each.select("doc_id", F.posexplode("codes").alias("nth", "f")).select("doc_id", "nth", "f.f1", "f.f2")
    return rows.select(F.when(F.col("nth") == 0, F.col("doc_id")).otherwise(F.xxhash64("doc_id", "f1", "f2")).alias("node"), "doc_id", "nth", "f1", "f2")


def distinct_codes(codes: DataFrame, node: str = "doc_id") -> DataFrame:
    return codes.groupBy("f1", "f2").agg(F.min(node).alias("doc_id")).select("doc_id", "f1", "f2")


def near_pairs(codes: DataFrame, radius: int = RADIUS, check_radius: int = CHECK_RADIUS, forest: bool = False) -> DataFrame:
    """(u, v), u < v, of the near duplicates among documents with distinct fingerprints.

    forest: of the pairs that a task has verified it gives only as many as connect the same documents, so that a group of
    thousands doesn't become millions of pairs in the shuffle.
    """
    parts = plan(codes, radius)
    probes = codes.mapInArrow(_probes(parts), "key long, far byte, doc_id long, f1 long, f2 long")
    return probes.repartition("key").mapInArrow(_verify(parts, radius, check_radius, forest=forest), "u long, v long").distinct()


def components(edges: DataFrame, u: str = "u", v: str = "v") -> DataFrame:
    """(node, root): the smallest node of the component of each node that has an edge.

    Alternating star contractions: hang the larger neighbours, then the smaller ones, on the smallest; the number of
    rounds grows with the logarithm of the component's size. Each round is cut by a checkpoint.
    """
    edges = cut(edges.select(F.least(u, v).alias("u"), F.greatest(u, v).alias("v")).where("u <> v").distinct())
    w = Window.partitionBy("a")
    while True:
        both = edges.select(F.col("u").alias("a"), F.col("v").alias("b")).union(edges.select(F.col("v").alias("a"), F.col("u").alias("b")))
        large = both.withColumn("m", F.least(F.min("b").over(w), "a")).where("b > a").select(F.col("m").alias("u"), F.col("b").alias("v")).distinct()
        small = large.select(F.col("v").alias("a"), F.col("u").alias("b")).withColumn("m", F.min("b").over(w))
        after = cut(small.select(F.col("m").alias("u"), F.explode(F.array("a", "b")).alias("v")).where("u <> v").distinct())
        if after.exceptAll(edges).isEmpty() and edges.exceptAll(after).isEmpty():
            return after.select(F.col("v").alias("node"), F.col("u").alias("root")).union(after.select("u", "u").distinct())
        edges = after


def grouped(docs: DataFrame, radius: int = RADIUS, check_radius: int = CHECK_RADIUS) -> DataFrame:
    """(doc_id, f1, f2, group_id, group_size, keep) of every document that has a near duplicate."""
    codes = cut(documents(fingerprints(docs)))
    unique = cut(distinct_codes(codes, "node"))
    roots = components(near_pairs(unique, radius, check_radius, forest=True))
    lead = unique.join(roots, unique.doc_id == roots.node, "left").select("f1", "f2", F.coalesce("root", "doc_id").alias("lead"))
    member = codes.join(lead, ["f1", "f2"]).select("doc_id", "nth", "f1", "f2", "lead")
    size = member.groupBy("lead").agg(F.count("*").alias("group_size"), F.min(F.struct("doc_id", "nth")).alias("first")).where("group_size > 1")
    keep = (F.col("doc_id") == F.col("first.doc_id")) & (F.col("nth") == F.col("first.nth"))
    return member.join(size, "lead").select("doc_id", "f1", "f2", F.col("first.doc_id").alias("group_id"), "group_size", keep.alias("keep"))


def near_duplicates(docs: DataFrame, radius: int = RADIUS, check_radius: int = CHECK_RADIUS) -> DataFrame:
    """(doc_id, group_id, group_size, keep) of every document that has a near duplicate."""
    return grouped(docs, radius, check_radius).select("doc_id", "group_id", "group_size", "keep")


def without_near_duplicates(docs: DataFrame, radius: int = RADIUS, check_radius: int = CHECK_RADIUS) -> DataFrame:
    """docs with one document of each group, with all columns."""
    drop = grouped(docs, radius, check_radius).where("NOT keep").select(F.col("doc_id").cast("long").alias("id"), "f1", "f2")
    again = docs.groupBy(F.col("doc_id").cast("long").alias("id")).count().where("count > 1 AND id IS NOT NULL").select("id")
    again = cut(again)
    rows = docs.select(F.struct("*").alias("row"), F.col("doc_id").cast("long").alias("own"))
    if again.isEmpty():  # the usual case: no text goes through a second shuffle
        return rows.join(drop, rows.own == drop.id, "left_anti").select("row.*")
    drop = cut(drop)
    once = rows.join(again, rows.own == again.id, "left_anti").join(drop, F.col("own") == drop.id, "left_anti").select("row")
    twice = rows.join(again, rows.own == again.id, "left_semi").withColumn("f", F.arrow_udf(_of_text, "array<long>")(F.col("row.text").cast("string")))
    some = twice.where("f IS NOT NULL").groupBy("own", "f").agg(F.first("row").alias("row"))
    kept = some.join(drop, (F.col("own") == drop.id) & (F.col("f")[0] == drop.f1) & (F.col("f")[1] == drop.f2), "left_anti")
    return once.unionByName(twice.where("f IS NULL").select("row")).unionByName(kept.select("row")).select("row.*")


def op5_simhash_near_dedup(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(read(spark, sf_dir, "documents"))
