"""The measures by hand, by definition, and their invariants."""

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from gramscope.config import IdentifyConfig
from gramscope.functions.kernel import Table, probe_totals
from gramscope.plans.identify import accumulate
from gramscope.plans.measures import MEASURES, best_is_max, score_reference, scores, value

P = {"a": (0.5, 1), "b": (0.3, 2), "c": (0.2, 3)}
Q = {"a": (0.4, 1), "b": (0.4, 2), "d": (0.2, 3)}
FLOOR, KEEP = 1e-6, 1000
L = math.log(FLOOR)
ln = math.log

#: Worked out by hand for P and Q.
BY_HAND = {
    ("lpd", "shared"): ln(0.5) + ln(0.3) - 2 * ln(0.4), ("lpd", "robust"): ln(0.5) + ln(0.3) + ln(0.2) - 2 * ln(0.4) - L, ("alpd", "shared"): 2 * ln(0.4) - ln(0.5) - ln(0.3),
    ("ce", "shared"): 0.8 * ln(0.4), ("ce", "robust"): 0.8 * ln(0.4) + 0.2 * L, ("re", "shared"): (0.5 * ln(0.5) + 0.3 * ln(0.3)) / ln(0.4), ("re", "robust"): (0.5 * ln(0.5) + 0.3 * ln(0.3)) / ln(0.4) + 0.2 * ln(0.2) / L,
    ("jc", "shared"): ln(0.5) + ln(0.3) + 2 * ln(0.4), ("jc", "robust"): ln(0.5) + ln(0.3) + 2 * ln(0.4) + 2 * ln(0.2) + 2 * L, ("ct", "shared"): 0.0, ("ct", "robust"): 1000.0,
    ("mce", "shared"): 0.8 * ln(0.4) + 0.4 * (ln(0.5) + ln(0.3)), ("mce", "robust"): 0.8 * ln(0.4) + 0.2 * L + 0.4 * (ln(0.5) + ln(0.3)) + 0.2 * L, ("kl", "shared"): 0.5 * ln(0.5 / 0.4) + 0.3 * ln(0.3 / 0.4), ("dl", "shared"): 2.0,
    ("alpd_absdiff", "shared"): abs(ln(0.5 / 0.4)) + abs(ln(0.3 / 0.4)), ("dl_own", "shared"): 2 * (ln(0.5) + ln(0.3) + 2 * ln(0.4)) / (ln(0.5) + ln(0.3) + ln(0.2) + 2 * ln(0.4) + ln(0.2)),
}


def kernel_value(p, q, name, preset):
    """The measure as the kernel computes it, for one model."""
    grams = sorted(q)
    table = Table.of(np.arange(len(q)), np.zeros(len(q), int), np.array([q[g][0] for g in grams]), np.array([float(q[g][1]) for g in grams]), len(q), 1)
    mine = sorted(p)
    shared = [g for g in mine if g in q]
    x = table.sums(np.array([grams.index(g) for g in shared], int), np.array([p[g][0] for g in shared]), np.array([float(p[g][1]) for g in shared]))
    return float(np.broadcast_to(value(name, preset, x, probe_totals(np.array([p[g][0] for g in mine])), table.totals, FLOOR, KEEP), 1)[0])


def model(rng, n, vocabulary):
    c = sorted((rng.randint(1, 50) for _ in range(n)), reverse=True)
    return {g: (v / sum(c), i + 1) for i, (g, v) in enumerate(zip(rng.sample(vocabulary, n), c))}


@pytest.mark.parametrize("case", BY_HAND)
def test_by_hand(case):
    assert score_reference(P, Q, *case, FLOOR, KEEP) == pytest.approx(BY_HAND[case])
    assert kernel_value(P, Q, *case) == pytest.approx(BY_HAND[case])


@pytest.mark.parametrize("preset", ["robust", "shared"])
@pytest.mark.parametrize("name", MEASURES)
def test_kernel_equals_definition(name, preset):
    rng, vocabulary = random.Random(2), [f"{i:02x}" for i in range(40)]
    cases = [(model(rng, rng.randint(1, 20), vocabulary), model(rng, rng.randint(1, 20), vocabulary)) for _ in range(30)]
    cases += [(P, P), ({"a": (1.0, 1)}, {"a": (1.0, 1)}), ({"a": (1.0, 1)}, {"b": (1.0, 1)})]
    for p, q in cases:
        want = score_reference(p, q, name, preset, FLOOR, KEEP)
        got = kernel_value(p, q, name, preset)
        assert got == pytest.approx(want, nan_ok=True)
        if MEASURES[name].symmetric:
            assert kernel_value(q, p, name, preset) == pytest.approx(got, nan_ok=True)


@pytest.mark.parametrize("preset", ["robust", "shared"])
def test_plan_equals_definition(spark, preset):
    rng, vocabulary = random.Random(3), [f"{i:02X}" for i in range(30)]
    tests = {f"t{i}": model(rng, rng.randint(1, 15), vocabulary) for i in range(6)}
    pairs = {f"m{i}": model(rng, rng.randint(1, 15), vocabulary) for i in range(4)} | {"none": {"FF": (1.0, 1)}}
    rows = lambda d: [(k, g, 0, p, ln(p), r) for k, m in d.items() for g, (p, r) in m.items()]
    t = spark.createDataFrame(rows(tests), "test_id string, gram string, cnt long, prob double, logp double, rank int")
    m = spark.createDataFrame(rows(pairs), "pair string, gram string, cnt long, prob double, logp double, rank int")
    got = scores(accumulate(t, m), list(MEASURES), preset, IdentifyConfig()).collect()
    assert len(got) == len(tests) * len(pairs)
    for r in got:
        for name in MEASURES:
            want = score_reference(tests[r.test_id], pairs[r.pair], name, preset, FLOOR, KEEP)
            assert (r[name] if r[name] is not None else math.nan) == pytest.approx(want, nan_ok=True), name


def test_invariants():
    rng, vocabulary = random.Random(4), [f"{i:02x}" for i in range(40)]
    for _ in range(20):
        p, q = model(rng, 15, vocabulary), model(rng, 12, vocabulary)
        v = {(n, s): kernel_value(p, q, n, s) for n in MEASURES for s in ("robust", "shared")}
        for s in ("robust", "shared"):
            assert v["alpd", s] == pytest.approx(-v["lpd", s]) and v["dl", s] == 2.0
        entropy = sum(x * ln(x) for x, _ in p.values())
        assert v["kl", "robust"] == pytest.approx(entropy - v["ce", "robust"]) and v["kl", "robust"] > -1e-3


def test_polarity_is_part_of_the_definition():
    assert best_is_max("mce", "robust") and not best_is_max("mce", "shared") and not best_is_max("ct", "robust")


@pytest.mark.parametrize("bad", [{"max_n": 0}, {"max_n": 8}, {"t": 0}, {"preset": "x"}, {"floor": 0.0}, {"measure": "x"}, {"prob_base": "x"}, {"keep_c": 0}])
def test_bad_parameters(bad):
    with pytest.raises(ValueError):
        IdentifyConfig(**bad)


def test_functions_are_columns(spark):
    assert spark.range(1).select(F.lit(1)).count() == 1
