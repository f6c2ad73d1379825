"""The similarity measures, from sums over the grams two models share and the totals of each model.

p, q are probabilities of the test and the training model, r, s ranks. With the preset ``robust`` a gram that a model
lacks has weight 0 and counts as the floor inside logarithms, so that sums over a union of supports follow from the shared
grams and the totals; ``shared`` sums over shared grams alone. Which end is best differs by measure and preset and is part
of the definition, never inferred. The same formulas serve Columns and arrays.
"""

from __future__ import annotations

import math
from functools import lru_cache
from typing import Any, NamedTuple

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import IdentifyConfig

#: Sums over shared grams: number, ln p, ln q, p, q, p ln q, q ln p, p ln p, q ln q, p ln p / ln q, q ln q / ln p, |r - s|, |ln p - ln q|
SUMS = ("i", "lp", "lq", "p", "q", "p_lq", "q_lp", "p_lp", "q_lq", "p_ratio", "q_ratio", "rank", "gap")
TOTALS = ("n", "s", "k", "h")


class Measure(NamedTuple):
    """Values by preset, and whether the largest is best by preset."""

    robust: Any
    shared: Any
    robust_max: bool
    shared_max: bool
    symmetric: bool


def _ratio(a, b):
    if isinstance(a, Column) or isinstance(b, Column):
        return F.try_divide(a, b)
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where(np.asarray(b) == 0, np.nan, np.asarray(a, float) / np.where(np.asarray(b) == 0, 1, b))


# each takes the sums x, the totals t of the test and m of the training model, the log of the floor and the rank penalty
_lpd = lambda x, t, m, f, keep: t["k"] - t["n"] * f - (x["lq"] - x["i"] * f)
_re = lambda x, t, m, f, keep: t["h"] / f + x["p_ratio"] - x["p_lp"] / f
_own = lambda x, t, m, f, keep: 2 * (x["lp"] + x["lq"]) - t["k"] - m["k"]
_dl_own = lambda x, t, m, f, keep: _ratio(2 * (x["lp"] + x["lq"]), t["k"] + m["k"])
_two = lambda x, t, m, f, keep: x["i"] * 0.0 + 2.0

MEASURES: dict[str, Measure] = {
    "lpd": Measure(_lpd, lambda x, t, m, f, keep: x["lp"] - x["lq"], False, True, False),
    "alpd": Measure(lambda *a: -_lpd(*a), lambda x, t, m, f, keep: x["lq"] - x["lp"], True, False, False),
    "alpd_absdiff": Measure(lambda x, t, m, f, keep: t["k"] - t["n"] * f + x["gap"] - (x["lp"] - x["i"] * f), lambda x, t, m, f, keep: x["gap"], False, True, False),
    "ce": Measure(lambda x, t, m, f, keep: f * t["s"] + x["p_lq"] - f * x["p"], lambda x, t, m, f, keep: x["p_lq"], True, False, False),
    "re": Measure(_re, lambda x, t, m, f, keep: x["p_ratio"], True, True, False),
    "kl": Measure(lambda x, t, m, f, keep: t["h"] - f * t["s"] - (x["p_lq"] - f * x["p"]), lambda x, t, m, f, keep: x["p_lp"] - x["p_lq"], False, True, False),
    "ct": Measure(lambda x, t, m, f, keep: keep * t["n"] + x["rank"] - keep * x["i"], lambda x, t, m, f, keep: x["rank"] * 1.0, False, True, False),
    "jc": Measure(lambda x, t, m, f, keep: t["k"] + m["k"] + f * (t["n"] + m["n"] - 2 * x["i"]), lambda x, t, m, f, keep: x["lp"] + x["lq"], True, False, True),
    "jc_own": Measure(_own, _own, False, False, True),
    "dl": Measure(_two, _two, True, True, True),
    "dl_own": Measure(_dl_own, _dl_own, True, True, True),
    "mre": Measure(lambda x, t, m, f, keep: _re(x, t, m, f, keep) + m["h"] / f + x["q_ratio"] - x["q_lq"] / f, lambda x, t, m, f, keep: x["p_ratio"] + x["q_ratio"], True, True, True),
    "mce": Measure(lambda x, t, m, f, keep: f * (t["s"] + m["s"]) + x["p_lq"] - f * x["p"] + x["q_lp"] - f * x["q"], lambda x, t, m, f, keep: x["p_lq"] + x["q_lp"], True, False, True),
}
#: Scores that agree to so many decimals are ties, which go to the smaller pair name: models of one language in two encodings give
#: the same score for plain ASCII, up to the order in which terms are added.
TIE_DECIMALS = 6
#: The eight measures that were reported, in their order.
REPORTED = ("lpd", "alpd", "ce", "re", "ct", "jc", "mre", "mce")


def best_is_max(name: str, preset: str) -> bool:
    return MEASURES[name].robust_max if preset == "robust" else MEASURES[name].shared_max


class _Noted(dict):
    """A dict that notes what is asked of it."""

    def __missing__(self, key: str) -> float:
        self[key] = 1.0
        return 1.0


@lru_cache(None)
def needed(name: str, preset: str) -> frozenset[str]:
    """The sums over shared grams that a measure reads."""
    x = _Noted()
    value(name, preset, x, _Noted(), _Noted(), 0.5, 1)
    return frozenset(x)


def measure_expr(name: str, preset: str = "robust", floor: float = 1e-6, keep: int = 1000) -> Column:
    """The measure over columns x_<sum>, t_<total> and m_<total>."""
    return value(name, preset, {s: F.col(f"x_{s}") for s in SUMS}, {s: F.col(f"t_{s}") for s in TOTALS}, {s: F.col(f"m_{s}") for s in TOTALS}, floor, keep)


def value(name: str, preset: str, x: dict, t: dict, m: dict, floor: float, keep: int):
    return getattr(MEASURES[name], preset)(x, t, m, math.log(floor), float(keep))


def sums() -> list[Column]:
    """Aggregates of the shared grams of two models with columns p, logp, rank and q, logq, s."""
    p, q, lp, lq = (F.col(c) for c in ("p", "q", "lp", "lq"))
    zero = lambda c: F.coalesce(F.sum(c), F.lit(0.0))
    terms = {"lp": lp, "lq": lq, "p": p, "q": q, "p_lq": p * lq, "q_lp": q * lp, "p_lp": p * lp, "q_lq": q * lq, "p_ratio": p * F.coalesce(F.try_divide(lp, lq), F.lit(0.0)), "q_ratio": q * F.coalesce(F.try_divide(lq, lp), F.lit(0.0)), "rank": F.abs(F.col("r") - F.col("s")).cast("double"), "gap": F.abs(lp - lq)}
    return [F.count(q).alias("x_i"), *[zero(F.when(q.isNotNull(), e)).alias(f"x_{n}") for n, e in terms.items()]]


def score_all(tests: DataFrame, test_totals: DataFrame, models: DataFrame, model_totals: DataFrame, test_id: str = "test_id") -> DataFrame:
    """(test_id, pair, sums, totals) of every test and model: one broadcast join, one aggregate, no outer join of supports.

    tests: (test_id, gram, prob, logp, rank); models: (pair, gram, prob, logp, rank). Models don't grow with the data.
    """
    q = models.select("gram", F.col("pair"), F.col("prob").alias("q"), F.col("logp").alias("lq"), F.col("rank").alias("s"))
    p = tests.select(test_id, "gram", F.col("prob").alias("p"), F.col("logp").alias("lp"), F.col("rank").alias("r"))
    shared = p.join(F.broadcast(q), "gram").groupBy(test_id, "pair").agg(*sums())
    t = test_totals.select(test_id, *[F.col(c).alias(f"t_{c}") for c in TOTALS])
    m = model_totals.select("pair", *[F.col(c).alias(f"m_{c}") for c in TOTALS])
    grid = t.crossJoin(F.broadcast(m))
    return grid.join(shared, [test_id, "pair"], "left").fillna(0, [f"x_{s}" for s in SUMS])


def score_pairs(tests: DataFrame, grid: DataFrame, models: DataFrame, test_id: str = "test_id") -> DataFrame:
    """The same for chosen pairs only: grid holds (test_id, pair, totals of the test); others never reach the aggregate."""
    q = models.select("gram", "pair", F.col("prob").alias("q"), F.col("logp").alias("lq"), F.col("rank").alias("s"))
    p = tests.select(test_id, "gram", F.col("prob").alias("p"), F.col("logp").alias("lp"), F.col("rank").alias("r"))
    shared = p.join(grid.select(test_id, "pair"), test_id).join(F.broadcast(q), ["gram", "pair"]).groupBy(test_id, "pair").agg(*sums())
    m = models.groupBy("pair").agg(F.count("*").alias("m_n"), F.sum("prob").alias("m_s"), F.sum("logp").alias("m_k"), F.sum(F.col("prob") * F.col("logp")).alias("m_h"))
    return grid.join(F.broadcast(m), "pair").join(shared, [test_id, "pair"], "left").fillna(0, [f"x_{s}" for s in SUMS])


def scores(accumulated: DataFrame, names: list[str], preset: str, cfg: IdentifyConfig, keep: int | None = None, test_id: str = "test_id") -> DataFrame:
    """(test_id, pair, one column for each measure)."""
    return accumulated.select(test_id, "pair", *[measure_expr(n, preset, cfg.floor, keep or cfg.keep_c).alias(n) for n in names])


def score_reference(p: dict[str, tuple[float, int]], q: dict[str, tuple[float, int]], name: str, preset: str, floor: float, keep: int) -> float:
    """A measure by its definition, term by term over supports; gram -> (probability, rank). For tests."""
    f = math.log(floor)
    ln = lambda d, g: math.log(d[g][0]) if g in d else f
    w = lambda d, g: d[g][0] if g in d else 0.0
    both, either = [g for g in p if g in q], sorted({*p, *q})
    over = list(p) if preset == "robust" else both
    union = either if preset == "robust" else both
    div = lambda a, b: a / b if b else 0.0
    own = sum(ln(p, g) for g in p) + sum(ln(q, g) for g in q)
    return {
        "lpd": lambda: sum(ln(p, g) - ln(q, g) for g in over), "alpd": lambda: sum(abs(ln(p, g)) - abs(ln(q, g)) for g in over), "alpd_absdiff": lambda: sum(abs(ln(p, g) - ln(q, g)) for g in over),
        "ce": lambda: sum(w(p, g) * ln(q, g) for g in over), "re": lambda: sum(w(p, g) * div(ln(p, g), ln(q, g)) for g in over), "kl": lambda: sum(w(p, g) * (ln(p, g) - ln(q, g)) for g in over),
        "ct": lambda: float(sum(abs(p[g][1] - q[g][1]) if g in q else keep for g in over)), "jc": lambda: sum(2 * (ln(p, g) + ln(q, g)) for g in union) - sum(ln(p, g) for g in union) - sum(ln(q, g) for g in union),
        "jc_own": lambda: 2 * sum(ln(p, g) + ln(q, g) for g in both) - own, "dl": lambda: 2.0, "dl_own": lambda: 2 * sum(ln(p, g) + ln(q, g) for g in both) / own if own else math.nan,
        "mre": lambda: sum(w(p, g) * div(ln(p, g), ln(q, g)) + w(q, g) * div(ln(q, g), ln(p, g)) for g in union), "mce": lambda: sum(w(p, g) * ln(q, g) + w(q, g) * ln(p, g) for g in union),
    }[name]()
