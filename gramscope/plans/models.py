"""Pruned models: counting, ranking, training, changing, storing."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import IdentifyConfig
from ..functions import encoded
from ..functions.grams import byte_gram_counts, char_grams, key_hex, key_order, word_grams
from ..sources.encodings import assume_utf8, decode_as, encoded_docs


def count_grams(grams: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, n, gram, cnt)."""
    return grams.groupBy(*keys, "n", "gram").agg(F.count("*").alias("cnt"))


def hex_order(gram: Column) -> Column:
    """Order of grams that engines agree on: by bytes."""
    return F.hex(F.encode(gram, "utf-8"))


def prune(counts: DataFrame, keep: int, keys: list[str], prob_base: str = "retained", order: Column | None = None) -> DataFrame:
    """(keys, n, gram, cnt, prob, logp, rank): the ``keep`` most frequent grams of each key; ties by order and gram.

    Partitions are pruned before the shuffle (WindowGroupLimit); that Spark does so up to a threshold of ranks is a setting of
    the session that may change at any time, raised here where it is below keep.
    """
    spark = counts.sparkSession
    if int(spark.conf.get("spark.sql.optimizer.windowGroupLimitThreshold", "1000")) < keep:
        spark.conf.set("spark.sql.optimizer.windowGroupLimitThreshold", str(keep))
    gram = order if order is not None else F.col("gram")
    by = Window.partitionBy(*keys).orderBy(F.desc("cnt"), "n", gram)
    if prob_base == "all":
        counts = counts.withColumn("base", F.sum("cnt").over(Window.partitionBy(*keys)))
    elif prob_base == "order":
        counts = counts.withColumn("base", F.sum("cnt").over(Window.partitionBy(*keys, "n")))
    ranked = counts.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= keep)
    if prob_base == "retained":
        ranked = ranked.withColumn("base", F.sum("cnt").over(Window.partitionBy(*keys)))
    return ranked.select(*keys, "n", "gram", "cnt", (F.col("cnt") / F.col("base")).alias("prob"), F.log(F.col("cnt") / F.col("base")).alias("logp"), "rank")


def totals(models: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, n, s, k, h, cnt): grams, sum of p, of ln p, of p ln p, of counts."""
    return models.groupBy(*keys).agg(
        F.count("*").alias("n"), F.sum("prob").alias("s"), F.sum("logp").alias("k"), F.sum(F.col("prob") * F.col("logp")).alias("h"), F.sum("cnt").alias("cnt")
    )


def byte_counts(texts: DataFrame, key: str = "pair", max_n: int = 4) -> DataFrame:
    """(key, n, gram, cnt) of byte grams, counted by the kernel; gram in hex."""
    raw = byte_gram_counts(texts, key, "bytes", max_n)
    return raw.select(key, key_order(F.col("gram_key")).alias("n"), key_hex(F.col("gram_key")).alias("gram"), "cnt")


def char_counts(texts: DataFrame, key: str = "pair", max_n: int = 4) -> DataFrame:
    return count_grams(char_grams(texts, [key], "text", max_n), [key])


def word_counts(texts: DataFrame, key: str = "pair", max_w: int = 3) -> DataFrame:
    return count_grams(word_grams(texts, [key], "text", max_w), [key])


@dataclass
class ModelSet:
    """Byte models and, if trained, word models, in long form: (pair, n, gram, cnt, prob, logp, rank)."""

    byte: DataFrame
    word: DataFrame | None
    cfg: IdentifyConfig

    def cached(self) -> ModelSet:
        return ModelSet(self.byte.persist(), None if self.word is None else self.word.persist(), self.cfg)

    def pairs(self) -> list[str]:
        return [r[0] for r in self.byte.select("pair").distinct().orderBy("pair").collect()]


def train(texts: DataFrame, cfg: IdentifyConfig = IdentifyConfig(), words: bool = True) -> ModelSet:
    """Models of each pair from (pair, bytes)."""
    if cfg.unit == "char":
        byte = prune(char_counts(texts.withColumn("text", assume_utf8(F.col("bytes"))), "pair", cfg.max_n), cfg.keep_c, ["pair"], cfg.prob_base, hex_order(F.col("gram")))
    else:
        byte = prune(byte_counts(texts, "pair", cfg.max_n), cfg.keep_c, ["pair"], cfg.prob_base)
    word = None
    if words:
        text = assume_utf8(F.col("bytes")) if cfg.word_reading == "utf-8" else decode_as(F.col("bytes"), F.split("pair", "::")[1])
        read = texts.select("pair", text.alias("text"))
        word = prune(word_counts(read, "pair", cfg.max_w), cfg.keep_w, ["pair"], cfg.prob_base, hex_order(F.col("gram")))
    return ModelSet(byte, word, cfg)


def train_encoded(docs: DataFrame, cfg: IdentifyConfig = IdentifyConfig()) -> ModelSet:
    """What :func:`train` makes of :func:`encoded_docs` of (doc_id, lang, text), from one count of the texts for all encodings."""
    if cfg.unit == "char" or cfg.max_n > encoded.RUN or cfg.max_w > 3 or cfg.prob_base != "retained" or cfg.word_reading != "utf-8":
        return train(encoded_docs(docs), cfg)
    raw = encoded.byte_gram_counts(docs.select("lang", "text"), cfg.max_n)
    byte = raw.select("pair", key_order(F.col("gram_key")).alias("n"), key_hex(F.col("gram_key")).alias("gram"), "cnt")
    word = encoded.word_gram_counts(docs, cfg.keep_w, cfg.max_w)
    return ModelSet(prune(byte, cfg.keep_c, ["pair"]), prune(word, cfg.keep_w, ["pair"], order=hex_order(F.col("gram"))), cfg)


def add_pair(models: ModelSet, texts: DataFrame) -> ModelSet:
    """The models with those of the pairs in texts added or replaced; the others stay as they are."""
    new = train(texts, models.cfg, models.word is not None)
    swap = lambda old, fresh: old.join(F.broadcast(fresh.select("pair").distinct()), "pair", "left_anti").unionByName(fresh)
    return ModelSet(swap(models.byte, new.byte), None if models.word is None else swap(models.word, new.word), models.cfg)


def merge_counts(a: DataFrame, b: DataFrame, key: str = "pair") -> DataFrame:
    """Sum of two tables of unpruned counts, for training in steps."""
    return a.unionByName(b).groupBy(key, "n", "gram").agg(F.sum("cnt").alias("cnt"))


def save(models: ModelSet, path: str, format: str = "parquet") -> None:
    """Store as Parquet by kind and pair, or as text under an assumed UTF-8, which loses grams that aren't."""
    both = models.byte.withColumn("kind", F.lit("c"))
    if models.word is not None:
        both = both.unionByName(models.word.withColumn("kind", F.lit("w")))
    if format == "parquet":
        both.repartition("kind", "pair").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("kind", "pair").parquet(path)
    else:
        gram = F.when(F.col("kind") == "c", assume_utf8(F.unhex("gram"))).otherwise(F.col("gram"))
        safe = F.regexp_replace(gram, "[\t\r\n\\x{0}]", " ")
        both.select(F.concat_ws("\t", "kind", "pair", safe, F.col("cnt").cast("string"), F.col("rank").cast("string")).alias("value")).write.mode("overwrite").text(path)


def load(spark: SparkSession, path: str, cfg: IdentifyConfig = IdentifyConfig(), format: str = "parquet") -> ModelSet:
    if format == "parquet":
        both = spark.read.parquet(path)
        word = both.where("kind = 'w'").drop("kind")
        return ModelSet(both.where("kind = 'c'").drop("kind"), word, cfg)
    part = F.split("value", "\t", -1)
    rows = spark.read.text(path).select(part[0].alias("kind"), part[1].alias("pair"), part[2].alias("gram"), part[3].cast("long").alias("cnt"))
    rows = rows.where("cnt IS NOT NULL").groupBy("kind", "pair", "gram").agg(F.sum("cnt").alias("cnt"))
    rows = rows.withColumn("gram", F.when(F.col("kind") == "c", F.hex(F.encode("gram", "utf-8"))).otherwise(F.col("gram")))
    rows = rows.withColumn("n", F.when(F.col("kind") == "c", F.length("gram") / 2).otherwise(F.size(F.split("gram", " "))).cast("int"))
    kind = lambda k, keep: prune(rows.where(F.col("kind") == k).drop("kind"), keep, ["pair"], "retained", hex_order(F.col("gram")))
    return ModelSet(kind("c", cfg.keep_c), kind("w", cfg.keep_w), cfg)


def model_bytes(models: DataFrame, binary: bool = True) -> DataFrame:
    """(pair, bytes): size of the grams with 12 bytes for the count and the rank of each."""
    size = F.length("gram") / 2 if binary else F.octet_length("gram")
    return models.groupBy("pair").agg(F.sum(size + 12).cast("long").alias("bytes"))
