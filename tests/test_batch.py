"""One count for all encodings and answers for many fragments at once, against what is done text by text."""

from collections import Counter

import numpy as np
import pytest

from gramscope.config import IdentifyConfig
from gramscope.functions import batch, kernel
from gramscope.functions.batch import Batch
from gramscope.functions.kernel import Scorer
from gramscope.plans import models, workloads
from gramscope.sources import encodings as enc
from gramscope.sources import splits

SMALL = "/root/testdata/sf0.001"
ODD = [
    (1, "de", "Größe  über\talles\n\nü Ä ü"), (2, "fr", " élève é è € naïve ça"), (3, "es", "niño “uno” Ġ Ċ †x a3 á"), (4, "en", "plain text  with two blanks"), (5, "en", ""),
    (6, "de", None), (7, "xx", "unknown"), (8, None, "none"), (9, "fr", "a😀b Ġ c"), (10, "en", "x"), (11, "es", "�\x00 \x85 Ã¤ Â\xa0"),
]


def same(a, b):
    return a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0


def rounded(m):
    return m.selectExpr("pair", "n", "gram", "cnt", "round(prob, 9) p", "rank")


@pytest.mark.parametrize("cfg", [IdentifyConfig(), IdentifyConfig(keep_c=40, keep_w=5)])
def test_models_of_all_encodings_from_one_count(spark, cfg):
    for docs in (spark.createDataFrame(ODD, "doc_id long, lang string, text string"), spark.read.parquet(f"{SMALL}/documents.parquet").where("doc_id < 60")):
        a, b = models.train_encoded(docs, cfg), models.train(enc.encoded_docs(docs), cfg)
        assert same(rounded(a.byte), rounded(b.byte)) and same(rounded(a.word), rounded(b.word))


@pytest.fixture(scope="module")
def scorer(spark):
    return workloads.pair_scorer(spark, SMALL)


def counted(rows, scorer, sizes, names=("mce",), presets=("robust",)):
    pieces = [(p, z, d[i * z : (i + 1) * z] if z else d) for p, d in rows for z in sizes for i in range(len(d) // z if z else 1)]
    return Counter((size, pair, name, preset, one, two, near) for size, pair, name, preset, _, _, one, two, near in scorer.answers(pieces, list(names), presets, [(1.0, 5)]))


def at_once(rows, scorer, sizes, names=("mce",), presets=("robust",)):
    out = Counter()
    for _, *key, n in Batch(scorer, list(names), presets).answers(rows, sizes):
        out[tuple(key)] += n
    return out


ROWS = [("en::utf-8", b""), ("de::utf-8", b"\xff\x00 \xc3 a\n\n"), ("xx::none", b"abc " * 40), ("fr::utf-16le", "élève ".encode("utf-16le") * 700), ("de::iso-8859-1", bytes(range(256)) * 12), ("es::utf-8", b" " * 130)]


def test_answers_at_once_equal_those_one_by_one(spark, scorer):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").where("doc_id % 5 = 0 AND doc_id < 80").collect()
    rows = ROWS + [(f"{r.lang}::{e}", enc.encode_bytes(r.text, e)) for r in docs for e in enc.LANGUAGES if r.lang in enc.LANGUAGES[e]]
    assert at_once(rows, scorer, (20, *splits.SIZES)) == counted(rows, scorer, (20, *splits.SIZES))
    names = ("lpd", "ce", "re", "jc", "mre", "mce", "dl_own")
    assert at_once(rows[:20], scorer, (50, 2000, 0), names, ("robust", "shared")) == counted(rows[:20], scorer, (50, 2000, 0), names, ("robust", "shared"))


def test_words_and_grams_that_are_cut(spark, scorer):
    tight = Scorer.__new__(Scorer)
    tight.__dict__ |= scorer.__dict__ | {"cfg": IdentifyConfig(keep_c=60, keep_w=7)}
    rows = ROWS + [("en::utf-8", b"the of and to the of and it the of in " * 9), ("en::utf-16le", "a b\ta c the of the".encode("utf-16le") * 30)]
    assert at_once(rows, tight, (20, 50, 200, 0)) == counted(rows, tight, (20, 50, 200, 0))


@pytest.mark.parametrize("name", ["confusable_groups", "error_details", "error_kinds", "noise", "known_one_side", "precision_by_size"])
def test_fragments_are_neither_shuffled_nor_scored_by_all_measures(spark, monkeypatch, name):
    """Before, each of these sent every fragment of every size through the scorer that takes texts one by one."""

    def never(*_, **__):
        raise AssertionError("one by one")

    monkeypatch.setattr(kernel.Scorer, "answers", never)
    monkeypatch.setattr(kernel.Scorer, "choose", never)
    monkeypatch.setattr(workloads, "test_fragments", never)
    monkeypatch.setattr(workloads, "_KEPT", {})
    assert workloads.QUERIES[name](spark, SMALL).count() > 0


def test_limits_and_variants(spark, scorer):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").where("doc_id % 5 = 0 AND doc_id < 40")
    found = batch.confusions(docs, (100,), scorer, ["mce"], ("robust",), workloads.KNOWN)
    tests = splits.fragments(enc.encoded_docs(docs), (100,)).selectExpr("pair", "bytes", "split(pair, '::')[0] l", "split(pair, '::')[1] e")
    for name, known in (("nothing", {}), ("language", {"known_lang": "l"}), ("encoding", {"known_enc": "e"})):
        one = kernel.identify(tests, scorer, ["pair"], **known).groupBy("pair", "best_pair").count()
        many = found.where(f"variant = '{name}'").groupBy("pair", "cwn").sum("n")
        assert same(one, many)


BOTH = ("robust", "shared")


def test_all_measures_at_once(spark, scorer):
    """Before, gaps between ranks and between logarithms (ct, alpd_absdiff) could only be scored text by text, and so all measures were."""
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").where("doc_id % 5 = 0 AND doc_id < 10").collect()
    rows = ROWS + [(f"{r.lang}::{e}", enc.encode_bytes(r.text, e)) for r in docs for e in enc.LANGUAGES if r.lang in enc.LANGUAGES[e]]
    sizes = (20, *splits.SIZES)
    assert at_once(rows, scorer, sizes, workloads.ALL, BOTH) == counted(rows, scorer, sizes, workloads.ALL, BOTH)


def test_all_measures_of_grams_that_are_cut_and_of_few_bytes(scorer):
    tight = Scorer.__new__(Scorer)
    tight.__dict__ |= scorer.__dict__ | {"cfg": IdentifyConfig(keep_c=60, keep_w=7)}
    rows = ROWS + [("en::utf-8", b"the of and to the of and it the of in " * 9), ("en::utf-16le", "a b\ta c the of the".encode("utf-16le") * 30)]
    assert at_once(rows, tight, (20, 50, 200, 0), workloads.ALL, BOTH) == counted(rows, tight, (20, 50, 200, 0), workloads.ALL, BOTH)
    for sizes in ((0,), (3, 1)):
        assert at_once(rows[:3], scorer, sizes, workloads.ALL, BOTH) == counted(rows[:3], scorer, sizes, workloads.ALL, BOTH)
    assert at_once(rows[:3], scorer, (2, 1)) == counted(rows[:3], scorer, (2, 1))


def test_ranks_by_count_order_and_place():
    levels = [([0, 0, 2], [1, 3, 1], [True, True, True]), ([0, 0, 0, 2], [3, 9, 1, 1], [True, True, False, True])]
    got = batch._ranked([(np.array(f), np.array(c), np.array(r)) for f, c, r in levels], 3)
    assert got[0].tolist() == [4, 2, 1] and got[1][[0, 1, 3]].tolist() == [3, 1, 2]


def one_pass(spark, monkeypatch, name):
    def never(*_, **__):
        raise AssertionError("one by one")

    monkeypatch.setattr(kernel.Scorer, "answers", never)
    monkeypatch.setattr(workloads, "test_fragments", never)
    monkeypatch.setattr(workloads, "_KEPT", {})
    return workloads.QUERIES[name](spark, SMALL)


def test_confusions_cut_and_score_texts_in_the_tasks(spark, monkeypatch):
    got = one_pass(spark, monkeypatch, "confusions")
    assert got.columns == ["size", "pair", "measure", "preset", "a", "t", "cn", "cwn", "short", "n"]
    assert got.select("measure", "preset", "size").distinct().count() == 13 * 2 * 7


def test_precision_table_scores_the_reported_measures_in_the_tasks(spark, monkeypatch):
    asked = []
    real = batch.confusions
    monkeypatch.setattr(batch, "confusions", lambda docs, sizes, scorer, names, *rest: asked.append(list(names)) or real(docs, sizes, scorer, names, *rest))
    rows = one_pass(spark, monkeypatch, "precision_table").collect()
    assert len(rows) == 2 * 7 * 2 and asked == [list(workloads.REPORTED)]
    workloads.all_confusions(spark, SMALL)
    monkeypatch.setattr(workloads, "_KEPT", {k: v for k, v in workloads._KEPT.items() if k[0] != "reported_confusions"})
    again = workloads.QUERIES["precision_table"](spark, SMALL).collect()
    assert sorted(map(str, again)) == sorted(map(str, rows)) and len(asked) == 2
