"""Repeated passages across documents, by compaction of a de Bruijn graph over tokens.

A vertex is a window of ``k`` tokens (128-bit content hash) that occurs twice or more in the corpus; an edge leads
from a window to the one that follows it in some document. Vertices where documents part or meet end a path; what
lies between is one path, traversed in full by every document that holds any of it. Paths that always follow one
another are then joined further, by joins that double the distance in each round. Spans of a document whose every
window is repeated are the repeated passages: a passage of ``k`` tokens or more that occurs elsewhere is found
whole, wherever it stands.

Cost. Whole-document copies (equal token hashes) are one sequence with a multiplicity, and stretches that only such
copies hold are one vertex. Windows are not all
shuffled: a window can repeat only if its minimizer, the least hash among its ``k - m + 1`` runs of ``m`` tokens, does,
and these anchors are about ``2 / (k - m + 2)`` of the positions. Only windows around repeated anchors become vertices.

Verification. Every window at its source coordinates (content, position) is hashed a second time from the bytes of its
tokens, by a hash that shares nothing with the first, token hashes included; windows are one vertex only if both agree, 128
bits in all. :func:`verified` compares spans with their sources token by token; it moves the texts once more, so it is apart.

A run of tokens that many documents hold doesn't gather in one task: a task tells of each run once, and knows by itself
that those it met twice are repeated. :func:`without_repeated` cuts passages from all but their sources.

Defined results: null texts, rows without doc_id and texts of fewer than ``k`` tokens have no spans. Rows that repeat
a doc_id with the same text are one document with two occurrences. Ties: the smallest (doc_id, start) is the source.
Extra columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import OTHER_BASE, SPACE, Rolling, chunks, cut, id_and_text, mix, normal, read, token_hashes, tokens

K, M = 50, 25
#: Anchors that a task holds before it tells of them.
HELD = 4_000_000
_TOKEN = re.compile(f"[^{re.escape(SPACE.decode())}]+")
KEYS = "doc_id long, g long, n int"
ANCHORS = "h long, g long, at int, known boolean"
WINDOWS = "v long, w long, g long, at int, len int, before int, after int, weight double"


def _least(x: np.ndarray, width: int) -> np.ndarray:
    """Least value in each window of ``width``."""
    done = 1
    while done < width:
        step = min(done, width - done)
        x = np.minimum(x[: len(x) - step], x[step:])
        done += step
    return x


def _sequences(batch: pa.RecordBatch, column: str) -> Iterator[tuple[range, np.ndarray, np.ndarray]]:
    """Rows of a chunk, the token hashes of all of them, and where each row begins."""
    texts = batch.column(column).to_pylist()
    for part in chunks(texts, [len(t or "") for t in texts]):
        yield range(part.start, part.stop), *token_hashes(texts[part])


def _content(roll: Rolling, a: int, b: int) -> int:
    """Hash of the tokens from a to b."""
    return int(mix((roll.sums[b : b + 1] - roll.sums[a : a + 1]) * roll.power[a : a + 1] + np.uint64(b - a))[0].view(np.int64))


def _keys(k: int):
    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("doc_id").to_numpy()
            for rows, hashes, start in _sequences(batch, "text"):
                roll, n = Rolling(hashes), np.diff(start)
                at = np.flatnonzero(n >= k)
                g = [_content(roll, start[i], start[i + 1]) for i in at]
                yield pa.RecordBatch.from_arrays([pa.array(ids[rows.start + at]), pa.array(g, pa.int64()), pa.array(n[at].astype(np.int32))], ["doc_id", "g", "n"])

    return kernel


def _told(h: np.ndarray, g: np.ndarray, at: np.ndarray, salt: int) -> pa.RecordBatch:
    """Distinct anchors of a task: of each run one under its hash, the others, known to be repeated, under keys that spread."""
    order = np.lexsort((at, g, h))
    h, g, at = h[order], g[order], at[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (g[1:] != g[:-1]) | (at[1:] != at[:-1])
    h, g, at = h[new], g[new], at[new]
    first = np.ones(len(h), bool)
    first[1:] = h[1:] != h[:-1]
    size = np.diff(np.append(np.flatnonzero(first), len(h)))
    spread = mix(g.view(np.uint64) ^ mix(h.view(np.uint64) + at.astype(np.uint64)) + np.uint64(salt)).view(np.int64)
    return pa.RecordBatch.from_arrays([pa.array(np.where(first, h, spread)), pa.array(g), pa.array(at), pa.array(np.repeat(size > 1, size))], ["h", "g", "at", "known"])


def _anchors(k: int, m: int):
    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[tuple[np.ndarray, ...]] = []
        held = 0
        for batch in batches:
            for rows, hashes, start in _sequences(batch, "text"):
                roll = Rolling(hashes)
                runs = roll.windows(m)
                for i in range(len(rows)):
                    a, b = start[i], start[i + 1]
                    if b - a >= k:
                        own = runs[a : b - m + 1]
                        at = np.flatnonzero(_chosen(own, _least(own, k - m + 1), k - m + 1))
                        out.append((own[at].view(np.int64), np.full(len(at), _content(roll, a, b)), at.astype(np.int32)))
                        held += len(at)
                if held > HELD:
                    yield _told(*(np.concatenate(c) for c in zip(*out)), held)
                    out, held = [], 0
        if out:
            yield _told(*(np.concatenate(c) for c in zip(*out)), held)

    return kernel


def _chosen(own: np.ndarray, least: np.ndarray, width: int) -> np.ndarray:
    """Which runs are the least of some window that holds them."""
    padded = np.concatenate([np.zeros(width - 1, np.uint64), least, np.zeros(width - 1, np.uint64)])
    most = np.uint64(0xFFFFFFFFFFFFFFFF) - _least(np.uint64(0xFFFFFFFFFFFFFFFF) - padded, width)
    return own == most


def _windows(k: int, m: int):
    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            groups, weights, copied, anchors = batch.column("g").to_numpy(), batch.column("weight").to_numpy(), batch.column("copies").to_numpy() > 1, batch.column("anchors")
            for rows, hashes, start in _sequences(batch, "text"):
                roll = Rolling(hashes)
                first, second, runs = roll.windows(k), Rolling(token_hashes(batch.column("text")[rows.start : rows.stop].to_pylist(), OTHER_BASE)[0]).windows(k), roll.windows(m)
                brief = (hashes >> np.uint64(33)).astype(np.int32)
                cols: list[list[np.ndarray]] = [[] for _ in range(8)]
                for i, row in enumerate(rows):
                    a, b = start[i], start[i + 1]
                    if b - a < k or _content(roll, a, b) != groups[row]:
                        continue  # another text under the same doc_id
                    own = runs[a : b - m + 1]
                    # a window can occur in other contents if its least run is among the repeated anchors
                    shared = np.isin(_least(own, k - m + 1), own[anchors[row].values.to_numpy()])
                    at = np.flatnonzero(shared)
                    end = a + at + k
                    new = [first[a + at].view(np.int64), second[a + at].view(np.int64), None, at, np.ones(len(at)), np.where(at > 0, brief[a + at - 1], -1), np.where(end < b, brief[np.minimum(end, len(brief) - 1)], -1)]
                    if copied[row]:  # what only its copies share needs no window of its own
                        edge = np.flatnonzero(np.diff(np.concatenate([[True], shared, [True]]).astype(np.int8)))
                        s, e = edge[::2], edge[1::2]
                        none = np.full(len(s), -1)
                        new = _with(new, [_local(groups[row], s), none, None, s, e - s, none, none])
                    n = len(new[0])
                    new[2] = np.full(n, groups[row])
                    new.append(np.full(n, weights[row]))
                    for c, x in zip(cols, new):
                        c.append(x)
                if cols[0]:
                    kinds = (np.int64, np.int64, np.int64, np.int32, np.int32, np.int32, np.int32, np.float64)
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c).astype(t)) for c, t in zip(cols, kinds)], ["v", "w", "g", "at", "len", "before", "after", "weight"])

    return kernel


def _local(g: int, at: np.ndarray) -> np.ndarray:
    """Names of stretches of one content."""
    return mix(np.int64(g).view(np.uint64) ^ mix(at.astype(np.uint64) + np.uint64(1))).view(np.int64)


def _with(a: list, b: list) -> list:
    return [None if x is None else np.concatenate([x, y]) for x, y in zip(a, b)]


def repeated_windows(docs: DataFrame, k: int = K, m: int = M) -> tuple[DataFrame, DataFrame]:
    """(doc_id, g) of the documents of k tokens or more, and the repeated stretches of windows of each content g:
    (v, g, at, len, occurrences, meet, part), the last two: whether documents come together before it or part after it.
    Stretches of more than one window are such that only copies of the whole content hold them."""
    docs = id_and_text(docs).where("doc_id IS NOT NULL AND text IS NOT NULL")
    keys = cut(docs.mapInArrow(_keys(k), KEYS).groupBy("g", "doc_id").agg(F.count("*").alias("rows"), F.max("n").alias("n")))
    leaders = keys.groupBy("g").agg(F.min("doc_id").alias("doc_id"), F.sum("rows").alias("copies"), F.min_by("rows", "doc_id").alias("rows"), F.max("n").alias("n"))
    run = Window.partitionBy("h")
    anchors = docs.mapInArrow(_anchors(k, m), ANCHORS).select("g", "at", (F.max("known").over(run) | (F.min("g").over(run) != F.max("g").over(run)) | (F.min("at").over(run) != F.max("at").over(run))).alias("again"))
    near = anchors.where("again").groupBy("g").agg(F.collect_set("at").alias("anchors"))
    leaders = cut(leaders.join(near, "g", "left").where("copies > 1 OR anchors IS NOT NULL"))
    wanted = leaders.where("anchors IS NOT NULL").select("doc_id", "g", "copies", (F.col("copies") / F.col("rows")).alias("weight"), "anchors")
    windows = docs.join(wanted, "doc_id").select("g", "copies", "weight", "anchors", "text").mapInArrow(_windows(k, m), WINDOWS)
    alone = leaders.where("anchors IS NULL").select(
        F.xxhash64("g").alias("v"), F.lit(-1).cast("long").alias("w"), "g", F.lit(0).alias("at"), (F.col("n") - k + 1).alias("len"), F.lit(-1).alias("before"), F.lit(-1).alias("after"), F.col("copies").cast("double").alias("weight")
    )
    same = Window.partitionBy("v", "w")
    flagged = windows.unionByName(alone).select(
        "v", "g", "at", "len", F.round(F.sum("weight").over(same)).cast("long").alias("occurrences"),
        (F.min("before").over(same) != F.max("before").over(same)).alias("meet"), (F.min("after").over(same) != F.max("after").over(same)).alias("part"),
    )
    return keys.select("doc_id", "g"), flagged.where("occurrences > 1")


def pieces(windows: DataFrame) -> DataFrame:
    """Paths as each document traverses them: (g, span, head, start, length, occurrences), in order of start."""
    order = Window.partitionBy("g").orderBy("at")
    rows = windows.withColumn("last", F.lag("at").over(order)).withColumn("upto", F.lag(F.col("at") + F.col("len")).over(order)).withColumn("parted", F.lag("part").over(order))
    rows = rows.withColumn("gap", F.coalesce(F.col("at") > F.col("upto"), F.lit(True)))
    rows = rows.withColumn("edge", F.col("gap") | ((F.col("at") != F.col("last")) & (F.col("meet") | F.col("parted"))))
    upto = order.rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.withColumn("span", F.sum(F.col("gap").cast("int")).over(upto)).withColumn("piece", F.sum(F.col("edge").cast("int")).over(upto))
    return rows.groupBy("g", "span", "piece").agg(
        F.min("at").alias("start"), (F.max(F.col("at") + F.col("len")) - F.min("at")).alias("length"), F.max("occurrences").alias("occurrences"),
        F.max(F.when(F.col("edge"), F.col("v"))).alias("head"),
    )


def joined_paths(parts: DataFrame) -> DataFrame:
    """(head, path): pieces that always follow one another get the head of the first as their path.

    Each round replaces the predecessor of a piece by the predecessor's, so chains of any length need as many
    rounds as the logarithm of it; rounds end when no piece has one. Rounds are cut by checkpoints.
    """
    order = Window.partitionBy("g", "span").orderBy("piece")
    links = parts.select("head", F.lag("head").over(order).alias("before"), F.lead("head").over(order).alias("after"))
    one = links.groupBy("head").agg(F.min("before").alias("b"), (F.min("before") == F.max("before")).alias("b1"), F.min("after").alias("a"), (F.min("after") == F.max("after")).alias("a1"), F.count("before").alias("nb"), F.count("after").alias("na"))
    back = one.where("b1").select("head", F.col("b").alias("to"))
    forth = one.where("a1").select(F.col("head").alias("to"), F.col("a").alias("head"))
    chain = cut(one.select("head").join(back.join(forth, ["head", "to"]).where("head <> to"), "head", "left").select("head", "to"))
    total = chain.count()
    rounds = 0
    while 1 << rounds <= total:
        step = chain.select(F.col("head").alias("to"), F.col("to").alias("further"))
        after = cut(chain.join(step, "to", "left").select("head", F.coalesce("further", "to").alias("to"), (F.col("further").isNotNull()).alias("moved")))
        chain, rounds = after.select("head", "to"), rounds + 1
        if after.where("moved").isEmpty():
            break
    return chain.select("head", F.coalesce("to", "head").alias("path"))


def traversals(docs: DataFrame, k: int = K, m: int = M) -> DataFrame:
    """(head, doc_id, g, span, piece, start, length, occurrences, path, source, own): the paths as every document traverses them.
    source: the smallest (doc_id, start) of the path; own: whether this is it."""
    keys, windows = repeated_windows(docs, k, m)
    parts = cut(pieces(windows))
    named = parts.join(joined_paths(parts), "head")
    every = keys.join(named, "g")
    first = every.groupBy("head").agg(F.min(F.struct("doc_id", "start")).alias("source"))
    return every.join(first, "head").withColumn("own", F.struct("doc_id", "start") == F.col("source"))


def repeated_spans(docs: DataFrame, k: int = K, m: int = M) -> DataFrame:
    """(doc_id, start_token, n_tokens, occurrences, paths, keep, source_id) of each repeated passage of each document.

    start_token counts tokens; occurrences: of the window of the passage that occurs most often; paths: the compacted
    paths it runs through; keep: whether every path of it has its source here, so that other places can be cut;
    source_id: the smallest document that is the source of one of its paths.
    """
    return traversals(docs, k, m).groupBy("doc_id", "g", "span").agg(
        F.min("start").cast("int").alias("start_token"), (F.sum("length") + k - 1).cast("int").alias("n_tokens"), F.max("occurrences").alias("occurrences"),
        F.array_sort(F.collect_set("path")).alias("paths"), F.min("own").alias("keep"), F.min("source.doc_id").alias("source_id"),
    ).drop("g", "span")


def verified(docs: DataFrame, found: DataFrame, k: int = K) -> DataFrame:
    """Which of the :func:`traversals` hold the same tokens as their source: (doc_id, start, length, source, same).

    Each document gives the tokens at its coordinates and at those for which it is a source; both meet by the coordinates
    of the source and are compared as strings."""
    spans = found.select("doc_id", "start", (F.col("length") + k - 1).alias("n"), F.col("source.doc_id").alias("s_doc"), F.col("source.start").alias("s_at")).distinct()
    wanted = spans.groupBy("doc_id").agg(F.collect_set(F.struct("start", "n")).alias("spans"))
    one = id_and_text(docs).dropDuplicates(["doc_id"]).join(wanted, "doc_id")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc, text, spans in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "text", "spans"))):
                words = tokens(text)
                rows += [(doc, x["start"], x["n"], " ".join(words[x["start"] : x["start"] + x["n"]])) for x in spans]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*rows)) or [()] * 4, (pa.int64(), pa.int32(), pa.int32(), pa.string()))], ["doc_id", "start", "n", "words"])

    held = one.mapInArrow(kernel, "doc_id long, start int, n int, words string")
    source = held.select(F.col("doc_id").alias("s_doc"), F.col("start").alias("s_at"), "n", F.col("words").alias("s_words"))
    return spans.join(held, ["doc_id", "start", "n"]).join(source, ["s_doc", "s_at", "n"]).select("doc_id", "start", (F.col("n") - k + 1).alias("length"), F.col("s_doc").alias("source_id"), (F.col("words") == F.col("s_words")).alias("same"))


def _shortened(text: str, cuts: list[tuple[int, int, bool]]) -> str:
    """A text without the tokens of spans (start, end, own) that are in no span of its own."""
    drop = np.zeros(max(e for _, e, _ in cuts) + 1, np.int8)
    for own in (False, True):
        for s, e, mine in cuts:
            if mine == own:
                drop[s:e] = not own
    out, at, number, gone = [], 0, 0, False
    for word in _TOKEN.finditer(text):
        if not normal(word.group()):
            continue
        now = number < len(drop) and bool(drop[number])
        if now and not gone:
            out.append(text[at : word.start()])
        if gone and not now:
            at = word.start()
        gone, number = now, number + 1
    return "".join(out) if gone else "".join(out) + text[at:]


def without_repeated(docs: DataFrame, k: int = K, m: int = M) -> DataFrame:
    """docs with the texts cut where a repeated passage has its source elsewhere; all rows and columns stay.

    A token goes if it is in a path whose source is another place and in none whose source is here. n_chars, if there is such a
    column, follows. Rows with null doc_id or text, and without such passages, stay as they are."""
    cuts = traversals(docs, k, m).groupBy("doc_id").agg(F.collect_list(F.struct("g", "start", (F.col("start") + F.col("length") + k - 1).alias("end"), "own")).alias("cuts"), F.min("own").alias("all_own"))
    cuts = cuts.where("NOT all_own").select(F.col("doc_id").alias("id"), "cuts")
    rows = docs.select(F.struct("*").alias("row"), F.col("doc_id").cast("long").alias("own_id"), F.col("text").cast("string").alias("body"))

    def shorten(texts: pa.Array, spans: pa.Array) -> pa.Array:
        out = texts.to_pylist()
        for i, cut_at in enumerate(spans.to_pylist()):
            if out[i] is None or not cut_at:
                continue
            hashes, start = token_hashes([out[i]])
            g = _content(Rolling(hashes), 0, len(hashes)) if len(hashes) >= k else None
            mine = [(x["start"], x["end"], x["own"]) for x in cut_at if x["g"] == g]
            if mine:
                out[i] = _shortened(out[i], mine)
        return pa.array(out, pa.string())

    cut_rows = rows.join(cuts, rows.own_id == cuts.id, "left").withColumn("new", F.when(F.col("cuts").isNull(), F.col("body")).otherwise(F.arrow_udf(shorten, "string")("body", "cuts")))
    n_chars = (F.col("row.n_chars") + F.coalesce(F.length("new") - F.length("body"), F.lit(0))).cast(docs.schema["n_chars"].dataType) if "n_chars" in docs.columns else None
    return cut_rows.select(*[F.col("new").alias(c) if c == "text" else n_chars.alias(c) if c == "n_chars" else F.col(f"row.`{c}`").alias(c) for c in docs.columns])


def op2_substring_dedup(spark, sf_dir: str) -> DataFrame:
    return repeated_spans(read(spark, sf_dir, "documents"))
