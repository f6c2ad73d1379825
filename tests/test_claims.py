"""The reported behaviour on the given tables: which measure wins and how precision moves."""

import os

import pytest

from gramscope.functions.kernel import confusions
from gramscope.plans import evaluate, workloads

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def table(spark):
    if not os.path.exists(SF):
        pytest.skip("needs the given tables")
    pieces = workloads.test_fragments(spark, SF, (100, 500, 0))
    found = confusions(pieces, workloads.pair_scorer(spark, SF), ["lpd", "ce", "re", "kl", "ct", "jc", "mre", "mce", "dl"])
    return {(r.preset, r.measure, r.size): r for r in evaluate.precision(found, ["preset", "measure", "size"]).collect()}


def test_mutual_beats_one_sided_cross_entropy(table):
    for preset in ("robust", "shared"):
        for size in (100, 500, 0):
            assert table[preset, "mce", size].cn >= table[preset, "ce", size].cn


def test_ratio_measure_beats_relative_entropy(table):
    assert all(table[p, "re", s].cn >= table[p, "kl", s].cn for p in ("robust", "shared") for s in (100, 500, 0))


def test_more_text_is_better_for_the_good_measures(table):
    assert all(table[p, m, 500].cn >= table[p, m, 100].cn for p in ("robust", "shared") for m in ("re", "jc", "mre", "mce"))


def test_simple_measures_are_weak_on_shared_grams(table):
    assert table["shared", "ct", 100].cn < table["shared", "re", 100].cn - 10
    assert table["shared", "lpd", 0].cn < table["shared", "lpd", 100].cn
    assert all(table["shared", "dl", s].cn < 50 for s in (100, 500, 0))


def test_out_of_rank_with_its_penalty_is_behind_from_500_bytes_on(table):
    assert all(table["robust", "mce", s].cn >= table["robust", "ct", s].cn for s in (500, 0))


def test_gates(table):
    for size, least in ((100, 95.5), (500, 96.0), (0, 96.5)):
        for m in ("re", "jc", "mre", "mce"):
            assert table["robust", m, size].cn >= least and table["shared", m, size].cn >= least


def test_words_help_the_default(table):
    assert all(table["robust", "mce", s].cwn >= table["robust", "mce", s].cn - 0.5 for s in (100, 500, 0))
    assert all(r.hit >= r.cn for r in table.values())
