"""Shared kernels: token hashes, rolling hashes over token arrays, lineage cuts."""

from __future__ import annotations

import tempfile
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

PUNCT = b"!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"
SPACE = b"\t\n\v\f\r\x1c\x1d\x1e\x1f "
BASE = np.uint64(0x9E3779B97F4A7C15)
#: Of a second hash of tokens that shares nothing with the first.
OTHER_BASE = np.uint64(0xC2B2AE3D27D4EB4F)
CHUNK_CHARS = 1_000_000
BLOCK = 1 << 20
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}
_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[list(SPACE)] = True


def powers(n: int, base: np.uint64 = BASE) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the base and of its inverse; kept by the process."""
    kept = _POWERS.get(int(base))
    if kept is None or len(kept[0]) < n:
        kept = []
        for x in (base, np.uint64(pow(int(base), -1, 1 << 64))):
            out = np.full(1 << (n - 1).bit_length(), x, np.uint64)
            out[0] = 1
            kept.append(np.multiply.accumulate(out))
        _POWERS[int(base)] = kept = tuple(kept)
    return kept[0][:n], kept[1][:n]


def mix(x: np.ndarray) -> np.ndarray:
    """Finalising permutation of 64-bit words."""
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(32)
    return x


_BYTES = {int(b): mix(np.arange(1, 257, dtype=np.uint64) * b) | np.uint64(1) for b in (BASE, OTHER_BASE)}


def normal(text: str | None) -> bytes:
    """Lower case UTF-8 without ASCII punctuation."""
    return text.lower().encode("utf-8", "surrogatepass").translate(None, PUNCT) if text else b""


def token_hashes(texts: list[str | None], base: np.uint64 = BASE) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all tokens, and where each text begins among them, with the end of the last.

    A token is what stands between ASCII white space, normalised; equal tokens have equal hashes anywhere. All texts are
    one byte array, hashed by differences of prefix sums, in blocks that end at white space.
    """
    raw = [normal(t) for t in texts]
    size = np.array([len(r) + 1 for r in raw], np.int64)
    data = np.frombuffer(b" ".join(raw) + b" ", np.uint8) if raw else np.zeros(0, np.uint8)
    hashes, starts, at = [], [], 0
    while at < len(data):
        end = min(at + BLOCK, len(data))
        if end < len(data):
            back = np.flatnonzero(_IS_SPACE[data[at:end]])
            if len(back):
                end = at + int(back[-1]) + 1
            else:
                ahead = np.flatnonzero(_IS_SPACE[data[end:]])
                end += int(ahead[0]) + 1
        block = data[at:end]
        space = np.empty(len(block) + 1, bool)
        space[0] = True
        np.take(_IS_SPACE, block, out=space[1:])
        edge = np.flatnonzero(space[1:] != space[:-1])
        first, last = edge[::2], edge[1::2]
        power, inverse = powers(len(block) + 1, base)
        sums = np.zeros(len(block) + 1, np.uint64)
        np.cumsum(_BYTES[int(base)][block] * inverse[:-1], out=sums[1:])
        hashes.append(mix((sums[last] - sums[first]) * power[first] + (last - first).astype(np.uint64)))
        starts.append(first + at)
        at = end
    where = np.concatenate(starts) if starts else np.zeros(0, np.int64)
    return np.concatenate(hashes) if hashes else np.zeros(0, np.uint64), np.searchsorted(where, np.concatenate([[0], np.cumsum(size)]))


def tokens(text: str | None) -> list[str]:
    """The normalised tokens of a text, as the kernels see them."""
    return [w.decode("utf-8", "surrogatepass") for w in normal(text).translate(bytes.maketrans(SPACE, b" " * len(SPACE))).split(b" ") if w]


class Rolling:
    """Hashes of all windows of a token-hash array; equal windows have equal hashes wherever they stand."""

    def __init__(self, hashes: np.ndarray):
        n = len(hashes)
        self.power, inverse = powers(n + 1)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(mix(hashes) * inverse[:n], out=self.sums[1:])

    def windows(self, width: int) -> np.ndarray:
        n = len(self.sums) - width
        if n <= 0:
            return np.zeros(0, np.uint64)
        return mix((self.sums[width:] - self.sums[:n]) * self.power[:n])


def chunks(rows: list, size: list[int], budget: int = CHUNK_CHARS) -> Iterator[slice]:
    """Consecutive slices of rows with about ``budget`` of size each, one row at least."""
    start = total = 0
    for i, s in enumerate(size):
        if total and total + s > budget:
            yield slice(start, i)
            start, total = i, 0
        total += s
    if start < len(rows):
        yield slice(start, len(rows))


def shared_folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``, which all executors reach. Without one only a local session gets a temporary folder;
    on a cluster that is an error."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder
    context = spark.sparkContext._jsc.sc()
    if context.getCheckpointDir().isDefined():
        return context.getCheckpointDir().get()
    if not context.isLocal():
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="checkpoint"))
    return context.getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """Cut lineage through a checkpoint in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def id_and_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only what an operator needs, under names no extra column can clash with."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
