"""Identification step by step, as relational plans, and end to end."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import IdentifyConfig
from ..functions import kernel
from ..functions.grams import word_grams
from ..session import cut
from ..sources.encodings import assume_utf8
from ..sources.readers import binary_files
from .measures import TIE_DECIMALS, TOTALS, best_is_max, score_all, score_pairs, scores
from .models import ModelSet, byte_counts, char_counts, count_grams, hex_order, prune, totals


def test_models(texts: DataFrame, cfg: IdentifyConfig, test_id: str = "test_id") -> DataFrame:
    """The pruned byte model, or character model, of each text (test_id, bytes)."""
    texts = texts.withColumn(test_id, F.col(test_id).cast("string"))
    if cfg.unit == "char":
        return prune(char_counts(texts.withColumn("text", assume_utf8(F.col("bytes"))), test_id, cfg.max_n), cfg.keep_c, [test_id], cfg.prob_base, hex_order(F.col("gram")))
    return prune(byte_counts(texts, test_id, cfg.max_n), cfg.keep_c, [test_id], cfg.prob_base)


def test_word_models(texts: DataFrame, cfg: IdentifyConfig, test_id: str = "test_id") -> DataFrame:
    read = texts.select(F.col(test_id).cast("string").alias(test_id), assume_utf8(F.col("bytes")).alias("text"))
    return prune(count_grams(word_grams(read, [test_id], "text", cfg.max_w), [test_id]), cfg.keep_w, [test_id], cfg.prob_base, hex_order(F.col("gram")))


def accumulate(tests: DataFrame, models: DataFrame, test_id: str = "test_id") -> DataFrame:
    return score_all(tests, totals(tests, [test_id]), models, totals(models, ["pair"]), test_id)


def directed(score: Column, measure: str, preset: str) -> Column:
    """The score turned so that the smallest is best; rounded, so that sums in another order don't break ties."""
    return F.round(-score if best_is_max(measure, preset) else score, TIE_DECIMALS)


def shortlist(sims: DataFrame, cfg: IdentifyConfig, sim: str = "sim_c", test_id: str = "test_id") -> DataFrame:
    """The t best pairs of each test with their position; ties go to the smaller name."""
    w = Window.partitionBy(test_id).orderBy(directed(F.col(sim), cfg.measure, cfg.preset), "pair")
    return sims.withColumn("pos", F.row_number().over(w)).where(F.col("pos") <= cfg.t)


def rescore(short: DataFrame, words: DataFrame | None, cfg: IdentifyConfig, test_id: str = "test_id") -> DataFrame:
    """Byte score plus weighted word score of the shortlist; without words the byte score."""
    if words is None or cfg.a == 0:
        return short.withColumn("sim_w", F.lit(0.0)).withColumn("score", F.col("sim_c"))
    both = short.join(words, [test_id, "pair"], "left").fillna(0.0, ["sim_w"])
    return both.withColumn("score", F.col("sim_c") + cfg.a * F.col("sim_w"))


def decide(scored: DataFrame, cfg: IdentifyConfig, test_id: str = "test_id") -> DataFrame:
    """(test_id, best_pair, score): one aggregate, no sort."""
    by = F.struct(directed(F.col("score"), cfg.measure, cfg.preset).alias("d"), "pair")
    return scored.groupBy(test_id).agg(F.min_by("pair", by).alias("best_pair"), F.min_by("score", by).alias("score"))


def identify_sql(texts: DataFrame, models: ModelSet, cfg: IdentifyConfig | None = None, test_id: str = "test_id") -> DataFrame:
    """The whole method as a relational plan: for small inputs and for checking. With a = 0 no word relation is planned."""
    cfg = cfg or models.cfg
    byte = scores(accumulate(test_models(texts, cfg, test_id), models.byte, test_id), [cfg.measure], cfg.preset, cfg, cfg.keep_c, test_id).withColumnRenamed(cfg.measure, "sim_c")
    short, words = shortlist(byte, cfg, test_id=test_id), None
    if cfg.a and models.word is not None:
        # the shortlist is cut once and only its pairs' word models are met: neither the byte part nor other pairs are computed twice
        short = cut(short)
        tests = test_word_models(texts, cfg, test_id)
        grid = totals(tests, [test_id]).select(test_id, *[F.col(c).alias(f"t_{c}") for c in TOTALS]).join(short.select(test_id, "pair"), test_id)
        words = scores(score_pairs(tests, grid, models.word, test_id), [cfg.measure], cfg.preset, cfg, cfg.keep_w, test_id).withColumnRenamed(cfg.measure, "sim_w")
    return decide(rescore(short, words, cfg, test_id), cfg, test_id)


def identify(texts: DataFrame, models: ModelSet, id_cols: list[str], cfg: IdentifyConfig | None = None, engine: str = "kernel", **known: str) -> DataFrame:
    """End to end; the kernel unless engine is ``sql``."""
    if engine == "sql":
        return identify_sql(texts, models, cfg, id_cols[0])
    return kernel.identify(texts, models, id_cols, "bytes", cfg, **known)


def identify_files(spark: SparkSession, glob: str, models: ModelSet) -> DataFrame:
    """Result of each file, by path."""
    return kernel.identify(binary_files(spark, glob), models, ["path"])


def identify_text(spark: SparkSession, data: str | bytes, models: ModelSet) -> str | None:
    """The pair of one text."""
    data = data.encode() if isinstance(data, str) else data
    return identify(spark.createDataFrame([(0, data)], "test_id int, bytes binary"), models, ["test_id"]).first()["best_pair"]
