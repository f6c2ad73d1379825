"""Choosing parameters on text that is in neither training nor test."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import IdentifyConfig
from ..functions.kernel import Scorer, confusions
from .models import ModelSet, hex_order, prune


def pruned_set(byte_counts: DataFrame, word_counts: DataFrame, cfg: IdentifyConfig) -> ModelSet:
    """Models of other orders and cuts from counts that aren't pruned; no text is read again."""
    byte = prune(byte_counts.where(F.col("n") <= cfg.max_n), cfg.keep_c, ["pair"], cfg.prob_base)
    return ModelSet(byte, prune(word_counts.where(F.col("n") <= cfg.max_w), cfg.keep_w, ["pair"], cfg.prob_base, hex_order(F.col("gram"))), cfg)


def tune(byte_counts: DataFrame, word_counts: DataFrame, fragments: DataFrame, grid: list[IdentifyConfig], weights: list[tuple[float, int]] | None = None) -> DataFrame:
    """(max_n, keep_c, keep_w, a, t, cn, cwn, tests) of each configuration: percent right on the fragments."""
    out = None
    for cfg in grid:
        found = confusions(fragments, Scorer.collect(pruned_set(byte_counts, word_counts, cfg)), [cfg.measure], (cfg.preset,), weights)
        right = lambda c: F.round(100 * F.sum(F.when(F.col(c) == F.col("pair"), F.col("n")).otherwise(0)) / F.sum("n"), 4)
        rows = found.groupBy("a", "t").agg(right("cn").alias("cn"), right("cwn").alias("cwn"), F.sum("n").alias("tests"))
        rows = rows.select(F.lit(cfg.max_n).alias("max_n"), F.lit(cfg.keep_c).alias("keep_c"), F.lit(cfg.keep_w).alias("keep_w"), "a", "t", "cn", "cwn", "tests")
        out = rows if out is None else out.unionByName(rows)
    return out


def em_weights(likelihoods: DataFrame, rounds: int = 12) -> tuple[float, float]:
    """Weights of two mixed sources, bytes and words, by expectation maximisation.

    likelihoods: (pc, pw), the normalised probability that either gives to the true pair. A round is one aggregate.
    """
    w = 0.5
    for _ in range(rounds):
        share = w * F.col("pw") / (w * F.col("pw") + (1 - w) * F.col("pc"))
        new = likelihoods.where("pw + pc > 0").agg(F.avg(share)).first()[0]
        if new is None or abs(new - w) < 1e-6:
            break
        w = new
    return 1 - w, w
