"""Beyond one answer for one text: spans of mixed pages, declarations, rules, and their combination."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.kernel import Scorer, identify
from ..sources.encodings import unicode_evidence
from .models import ModelSet


def visible_text(html: Column) -> Column:
    """Text of a page without scripts, styles, comments, tags and the usual entities."""
    text = F.regexp_replace(html, r"(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->", " ")
    text = F.regexp_replace(text, r"<[^>]*>", " ")
    for name, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&amp;", "&")):
        text = F.replace(text, F.lit(name), F.lit(char))
    return F.trim(F.regexp_replace(text, r"[ \t\r\n]+", " "))


def declared(html: Column) -> tuple[Column, Column]:
    """Language and charset that a page declares, lower case; empty where it doesn't."""
    lang = F.lower(F.regexp_extract(html, r'<html[^>]*\slang="([A-Za-z\-]+)"', 1))
    return lang, F.lower(F.regexp_extract(html, r'<meta[^>]*charset="?([A-Za-z0-9\-]+)', 1))


def spans(texts: DataFrame, models: ModelSet | Scorer, id_col: str = "page_id", window: int = 200, step: int = 100) -> DataFrame:
    """(id, start, end, pair) of stretches of a text (id, bytes) in one language-encoding: windows, each identified, then runs of equal answers.

    Runs share no bytes: where windows overlap, the earlier run ends at the middle of the overlap.
    """
    n = F.octet_length("bytes")
    last = F.greatest(F.lit(0), F.ceil((n - window) / step)).cast("int")
    cut = texts.where("bytes IS NOT NULL").withColumn("n", n).withColumn("i", F.explode(F.sequence(F.lit(0), last)))
    cut = cut.select(id_col, "n", "i", F.expr(f"substring(bytes, i * {step} + 1, {window})").alias("bytes"))
    found = identify(cut, models, [id_col, "n", "i"])
    order = Window.partitionBy(id_col).orderBy("i")
    runs = found.withColumn("new", F.coalesce((~F.lag("best_pair").over(order).eqNullSafe(F.col("best_pair"))).cast("int"), F.lit(1)))
    runs = runs.withColumn("run", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    merged = runs.groupBy(id_col, "n", "run", F.col("best_pair").alias("pair")).agg(F.min("i").alias("a"), F.max("i").alias("b"))
    half = (window - step) // 2
    start = F.when(F.col("a") == 0, F.lit(0)).otherwise(F.col("a") * step + half)
    w = Window.partitionBy(id_col).orderBy("run")
    return merged.withColumn("start", start.cast("int")).withColumn("end", F.coalesce(F.lead("start").over(w), F.col("n"))).select(id_col, "start", "end", "pair")


def with_declared(results: DataFrame, lang: str = "declared_lang", close: float = 0.05) -> DataFrame:
    """The declared language as a tie-break: taken where the margin is under ``close`` of the score, with the reason."""
    near = F.col("margin").isNotNull() & (F.col("margin") <= close * F.abs("score")) & (F.col(lang) != "")
    return results.withColumn("final_lang", F.when(near, F.col(lang)).otherwise(F.col("lang"))).withColumn("why", F.when(near, "declared").otherwise("scored"))


#: Blocks that stand beside the article of a page.
BLOCK = r"(?s)<(nav|header|footer|aside|article|main)\b[^>]*>(.*?)</\1>|<div[^>]*class=\"[^\"]*\b(ad|ads|advert|banner|sidebar|menu|footer|nav)\b[^\"]*\"[^>]*>(.*?)</div>"


def blocks(pages: DataFrame, html: str, id_cols: list[str]) -> DataFrame:
    """(ids, at, kind, text) of the blocks of each page in order: navigation, footers, advertisements, and ``body`` for what is in none.

    A page is split where blocks begin and end, so text is in one block only; inner blocks count with the outer one."""
    kinds = F.regexp_extract_all(html, F.lit(BLOCK), F.lit(0))
    marked = F.regexp_replace(html, BLOCK, "\u0001$0\u0001")
    part = F.posexplode(F.split(marked, "\u0001")).alias("at", "piece")
    rows = pages.select(*id_cols, kinds.alias("__kinds"), part)
    name = F.coalesce(F.nullif(F.regexp_extract("piece", r"^<(nav|header|footer|aside|article|main)\b", 1), F.lit("")), F.nullif(F.regexp_extract("piece", r"^<div[^>]*class=\"[^\"]*\b(ad|ads|advert|banner|sidebar|menu|footer|nav)\b", 1), F.lit("")), F.lit("body"))
    kind = F.when(F.array_contains("__kinds", F.col("piece")), name).otherwise("body")
    return rows.select(*id_cols, "at", kind.alias("kind"), visible_text(F.col("piece")).alias("text")).where("text <> ''")


def with_charset(texts: DataFrame, models: ModelSet | Scorer, id_cols: list[str], data: str = "bytes", charset: str = "declared_charset", close: float = 0.01) -> DataFrame:
    """Identification with the declared encoding as evidence: (ids, best_pair, bound_pair, gap, final_pair, why). Among the models of the declared
    encoding the best is taken if its score is within ``close`` of the best of all, as a share of it, and the bytes don't contradict
    the declaration by the Unicode rules; otherwise the best of all."""
    free = identify(texts, models, id_cols, data).select(*id_cols, "best_pair", "score")
    bound = identify(texts.withColumn("__charset", F.lower(charset)), models, id_cols, data, known_enc="__charset").select(*[F.col(c).alias(f"__of_{c}") for c in id_cols], F.col("best_pair").alias("__pair"), F.col("score").alias("__score"))
    same = None
    for c in id_cols:
        one = F.col(c).eqNullSafe(F.col(f"__of_{c}"))
        same = one if same is None else same & one
    evidence = unicode_evidence(F.col(data))
    against = (evidence.isin("utf-16le", "utf-16be") & (evidence != F.lower(charset))) | ((evidence == "none") & (F.lower(charset) == "utf-8")) | ((evidence == "utf-8") & ~F.lower(charset).isin("utf-8", ""))
    gap = F.when(F.col("__pair").isNotNull() & ~against, F.abs(F.col("score") - F.col("__score")) / F.abs("score"))
    both = free.join(bound, same).withColumn("gap", gap)
    near = F.coalesce(F.col("gap") <= close, F.lit(False))
    return both.select(*id_cols, "best_pair", F.col("__pair").alias("bound_pair"), "gap", F.when(near, F.col("__pair")).otherwise(F.col("best_pair")).alias("final_pair"), F.when(near, "declared").otherwise("scored").alias("why"))


def cascade(results: DataFrame, data: str = "bytes", lang: str = "declared_lang") -> DataFrame:
    """Rules and scores in order of priority, with the reason: the encoding by Unicode rules where they are certain, the language
    by the score, by the declaration where there is no score. No rule overrides the language of a clear score."""
    evidence = unicode_evidence(F.col(data))
    sure = evidence.isin("utf-8-bom", "utf-16le", "utf-16be", "utf-8")
    enc = F.when(sure, F.regexp_replace(evidence, "-bom", "")).otherwise(F.coalesce("enc", F.lit("utf-8")))
    by_score = F.col("lang").isNotNull()
    return results.select(
        "*", enc.alias("final_enc"), F.coalesce("lang", F.nullif(F.col(lang), F.lit(""))).alias("final_lang"),
        F.struct(F.when(sure, "rule").otherwise("score").alias("enc"), F.when(by_score, "score").otherwise("declared").alias("lang")).alias("why"),
    )
