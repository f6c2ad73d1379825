"""The methods as SQL functions: scalar, aggregate and table functions."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .grams import counted, gram_keys
from .kernel import Scorer


def register(spark: SparkSession, scorer: Scorer) -> None:
    """Register identify(bytes), pair_of(lang, enc), gram_model(bytes), byte_grams(text, n) and fragments(text, size)."""
    spark.udf.register("identify", identify_udf(spark, scorer))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pair_of(lang STRING, enc STRING) RETURNS STRING RETURN concat_ws('::', lang, enc)")
    spark.udf.register("gram_model", gram_model_udf(scorer.cfg.max_n, scorer.cfg.keep_c))
    spark.udtf.register("byte_grams", byte_grams_udtf())
    spark.udtf.register("fragments", fragments_udtf())


def identify_udf(spark: SparkSession, scorer: Scorer):
    """Arrow scalar function: bytes -> pair, null for null or empty."""
    shared = spark.sparkContext.broadcast(scorer)

    def one(data: bytes | None) -> str | None:
        s = shared.value
        best = s.choose(data, s.cfg) if data else []
        return s.pairs[best[0][0]] if best else None

    def run(values: pa.Array) -> pa.Array:
        return pa.array([one(v) for v in values.to_pylist()], pa.string())

    return F.arrow_udf(run, "string")


def gram_model_udf(max_n: int, keep: int):
    """Aggregate: bytes of a group -> map of gram (hex) to count, the most frequent kept. For groups of bounded size;
    training at scale goes through partial counts instead."""

    def model(data: pd.Series) -> dict:
        total: dict[int, int] = {}
        for d in data.dropna():
            keys, counts = counted(memory(d), max_n)
            for k, c in zip(keys.tolist(), counts.tolist()):
                total[k] = total.get(k, 0) + c
        best = sorted(total.items(), key=lambda x: (-x[1], x[0]))[:keep]
        return {f"{k & ((1 << 56) - 1):0{2 * (k >> 56)}X}": c for k, c in best}

    return F.pandas_udf(model, "map<string,bigint>", F.PandasUDFType.GROUPED_AGG)


def memory(data: bytes):
    import numpy as np

    return np.frombuffer(bytes(data), np.uint8)


def byte_grams_udtf():
    """Table function: one row for each byte gram of a text."""

    @F.udtf(returnType="n int, gram string")
    class ByteGrams:
        def eval(self, text: str, max_n: int):
            if text:
                for n, keys in enumerate(gram_keys(memory(text.encode()), max_n), 1):
                    for k in keys.tolist():
                        yield n, f"{k & ((1 << 56) - 1):0{2 * n}X}"

    return ByteGrams


def fragments_udtf():
    @F.udtf(returnType="frag_no int, piece string")
    class Fragments:
        def eval(self, text: str, size: int):
            for i in range(len(text or "") // size):
                yield i, text[i * size : (i + 1) * size]

    return Fragments


def lateral_grams(spark: SparkSession, docs: DataFrame, max_n: int) -> DataFrame:
    """(n, gram, cnt) through the table function and a lateral join."""
    docs.createOrReplaceTempView("__docs")
    spark.udtf.register("byte_grams", byte_grams_udtf())
    return spark.sql(f"SELECT g.n, g.gram, count(*) AS cnt FROM __docs, LATERAL byte_grams(text, {max_n}) g GROUP BY 1, 2")
