"""Accuracy and cost measures over identification results."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.grams import words


def precision(confusion: DataFrame, by: list[str]) -> DataFrame:
    """Percent of test sets with the right answer, without and with words, with their number."""
    right = lambda c: F.round(100 * F.sum(F.when(F.col(c) == F.col("pair"), F.col("n")).otherwise(0)) / F.sum("n"), 4)
    return confusion.groupBy(*by).agg(right("cn").alias("cn"), right("cwn").alias("cwn"), F.round(100 * F.sum(F.when(F.col("short"), F.col("n")).otherwise(0)) / F.sum("n"), 4).alias("hit"), F.sum("n").alias("tests"))


def errors(confusion: DataFrame, measure: str = "mce", preset: str = "robust") -> DataFrame:
    """(pair, answer, errors) over all sizes, without and with words together."""
    mine = confusion.where((F.col("measure") == measure) & (F.col("preset") == preset))
    both = mine.select("pair", F.inline(F.array(F.struct(F.col("cn").alias("answer")), F.struct(F.col("cwn").alias("answer")))), "n")
    return both.where(~F.col("answer").eqNullSafe(F.col("pair"))).groupBy("pair", "answer").agg(F.sum("n").alias("errors"))


def confusable(mistakes: DataFrame, least: int = 1) -> DataFrame:
    """Pairs of classes taken for each other, with the errors either way."""
    a = mistakes.select(F.least("pair", "answer").alias("one"), F.greatest("pair", "answer").alias("other"), "errors").where("one IS NOT NULL AND other IS NOT NULL")
    return a.groupBy("one", "other").agg(F.sum("errors").alias("errors")).where(F.col("errors") >= least)


def error_kinds(mistakes: DataFrame) -> DataFrame:
    """Errors within the same encoding, within the same language, and in all."""
    part = lambda c, i: F.split(c, "::")[i]
    count = lambda i: F.sum(F.when(part("pair", i) == part("answer", i), F.col("errors")).otherwise(0))
    return mistakes.agg(count(1).alias("same_encoding"), count(0).alias("same_language"), F.sum("errors").alias("errors"))


def winners(precisions: DataFrame, case: str = "cn") -> DataFrame:
    """The best measure of each size and preset; ties go to the name that sorts first."""
    w = Window.partitionBy("preset", "size").orderBy(F.desc(case), "measure")
    return precisions.withColumn("pos", F.row_number().over(w)).where("pos = 1").select("preset", "size", "measure", case)


def ablation(precisions: DataFrame) -> DataFrame:
    """What words change, by preset, measure and size."""
    return precisions.select("preset", "measure", "size", F.round(F.col("cwn") - F.col("cn"), 4).alias("delta"))


def size_effect(precisions: DataFrame) -> DataFrame:
    """Change of precision from each size to the next larger, the whole text last."""
    w = Window.partitionBy("preset", "measure").orderBy(F.when(F.col("size") == 0, 1 << 30).otherwise(F.col("size")))
    return precisions.select("preset", "measure", "size", "cn", F.round(F.col("cn") - F.lag("cn").over(w), 4).alias("change"))


def per_pair(confusion: DataFrame, case: str = "cn") -> DataFrame:
    """Recall, precision and F1 of each class by measure and preset."""
    keys = ["measure", "preset"]
    truth = confusion.groupBy(*keys, "pair").agg(F.sum("n").alias("truth"), F.sum(F.when(F.col(case) == F.col("pair"), F.col("n")).otherwise(0)).alias("hits"))
    said = confusion.groupBy(*keys, F.col(case).alias("pair")).agg(F.sum("n").alias("said"))
    both = truth.join(said, [*keys, "pair"], "left").fillna(0, ["said"])
    recall, exact = F.col("hits") / F.col("truth"), F.coalesce(F.try_divide("hits", "said"), F.lit(0.0))
    return both.select(*keys, "pair", F.round(recall, 6).alias("recall"), F.round(exact, 6).alias("exactness"), F.round(F.coalesce(F.try_divide(2 * recall * exact, recall + exact), F.lit(0.0)), 6).alias("f1"))


def majority(confusion: DataFrame) -> DataFrame:
    """The share of the most frequent class by size: what answering it always would reach."""
    one = confusion.where((F.col("measure") == "mce") & (F.col("preset") == "robust")).groupBy("size", "pair").agg(F.sum("n").alias("n"))
    return one.groupBy("size").agg(F.round(100 * F.max("n") / F.sum("n"), 4).alias("majority"), F.sum("n").alias("tests"))


def training_profile(encoded: DataFrame) -> DataFrame:
    """Documents, bytes and words of each pair; words of the text read as UTF-8."""
    return encoded.groupBy("pair").agg(F.count("*").alias("docs"), F.sum(F.octet_length("bytes")).alias("n_bytes"))


def text_profile(docs: DataFrame) -> DataFrame:
    """Documents, characters, words by language, with the extremes and the mean of characters."""
    return docs.groupBy("lang").agg(
        F.count("*").alias("docs"), F.sum(F.length("text")).alias("chars"), F.sum(F.size(words(F.col("text")))).alias("words"),
        F.min(F.length("text")).alias("min_chars"), F.max(F.length("text")).alias("max_chars"), F.round(F.avg(F.length("text")), 6).alias("avg_chars"),
    )


def ambiguity(pairs: DataFrame) -> DataFrame:
    """Encodings of each language and languages of each encoding, from (lang, enc)."""
    one = pairs.groupBy(F.lit("language").alias("side"), F.col("lang").alias("name")).agg(F.countDistinct("enc").alias("n"))
    return one.unionByName(pairs.groupBy(F.lit("encoding").alias("side"), F.col("enc").alias("name")).agg(F.countDistinct("lang").alias("n")))
