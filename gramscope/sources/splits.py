"""Training and test sets, fragments, leaks between them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

FOLDS = 5
SIZES = (50, 100, 200, 500, 1000, 2000, 0)


def split(docs: DataFrame, folds: int = FOLDS) -> tuple[DataFrame, DataFrame]:
    """Training and test documents: fold 0 is the test set."""
    return docs.where(F.pmod("doc_id", F.lit(folds)) != 0), docs.where(F.pmod("doc_id", F.lit(folds)) == 0)


def fragments(encoded: DataFrame, sizes: tuple[int, ...] = SIZES, tail: str = "drop") -> DataFrame:
    """(doc_id, pair, size, frag_no, bytes): texts cut into pieces of each size in bytes; size 0 is the whole text.

    tail: what becomes of the last piece if it is shorter, ``drop`` or ``keep``.
    """
    n = F.octet_length("bytes")
    pieces = F.explode(F.array(*map(F.lit, sizes)))
    rows = encoded.withColumn("size", pieces)
    count = F.when(F.col("size") == 0, F.lit(1)).when(F.lit(tail == "keep"), F.ceil(n / F.col("size"))).otherwise(F.floor(n / F.col("size"))).cast("int")
    rows = rows.withColumn("count", count).where("count > 0").withColumn("frag_no", F.explode(F.sequence(F.lit(0), F.col("count") - 1)))
    piece = F.when(F.col("size") == 0, F.col("bytes")).otherwise(F.expr("substring(bytes, frag_no * size + 1, size)"))
    return rows.select("doc_id", "pair", "size", "frag_no", piece.alias("bytes"))


def without_leaks(test: DataFrame, train: DataFrame) -> DataFrame:
    """Test texts that don't occur in training, compared by hash."""
    return test.join(train.select(F.xxhash64("text").alias("__h")).distinct(), F.xxhash64("text") == F.col("__h"), "left_anti")
