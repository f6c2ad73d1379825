"""Grams, models, identification, stores, streams: the plan, the kernel and plain Python agree."""

from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from gramscope.config import IdentifyConfig
from gramscope.functions import grams, kernel
from gramscope.functions.kernel import Scorer
from gramscope.plans import enhance, identify, models, tune
from gramscope.plans.measures import MEASURES
from gramscope.sources import encodings, splits
from gramscope.streaming import streams

TEXTS = {
    "en": "the cat sat on the mat and the dog ran over the hill to see the sea in the morning light of the day",
    "de": "der hund und die katze saßen auf der matte über dem hügel und sahen das meer am frühen morgen des tages",
    "fr": "le chat était assis sur le tapis et le chien courait au delà de la colline pour voir la mer à l'aube",
    "es": "el gato estaba sentado en la alfombra y el perro corría por la colina para ver el mar en la mañana",
}


def python_grams(data, max_n):
    return Counter((n, data[i : i + n].hex().upper()) for n in range(1, max_n + 1) for i in range(len(data) - n + 1))


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, lang, " ".join(t.split()[i % 7 :] * 4)) for lang, t in TEXTS.items() for i in range(6)]
    return spark.createDataFrame([(10 * i + j, lang, t, len(t)) for j, (i, lang, t) in enumerate(rows)], "doc_id long, lang string, text string, n_chars long")


@pytest.fixture(scope="module")
def trained(docs):
    return models.train(encodings.encoded_docs(docs), IdentifyConfig(keep_c=200, keep_w=100)).cached()


@pytest.mark.parametrize("data", [b"", b"a", b"ab", b"abc", b"abcd", b"abracadabra", bytes([0, 255, 0, 255, 7])])
def test_byte_grams(spark, data):
    df = spark.createDataFrame([("x", data), ("x", None)], "pair string, bytes binary")
    want = python_grams(data, 4)
    declared = models.count_grams(grams.byte_grams(df, ["pair"]), ["pair"])
    assert {(r.n, r.gram): r.cnt for r in declared.collect()} == want
    assert {(r.n, r.gram): r.cnt for r in models.byte_counts(df).collect()} == want
    assert sum(1 for _ in want.elements()) == sum(max(0, len(data) - n + 1) for n in range(1, 5))


def test_kernel_counts_stay_inside_texts(spark):
    df = spark.createDataFrame([("x", b"abc"), ("y", b"bcd"), ("x", b"cde"), (None, b"zz")], "pair string, bytes binary")
    got = {(r.pair, r.gram): r.cnt for r in models.byte_counts(df, max_n=2).collect()}
    assert got["x", "6263"] == 1 and ("x", "6363") not in got and got[None, "7A7A"] == 1 and got["x", "63"] == 2


def test_word_and_char_grams(spark):
    df = spark.createDataFrame([(1, " a\tb  a\nb "), (2, ""), (3, None)], "id long, text string")
    got = models.count_grams(grams.word_grams(df, ["id"]), ["id"]).collect()
    want = sum(grams.word_counter(" a\tb  a\nb ", 3), Counter())
    assert {r.gram: r.cnt for r in got} == want and want["a b"] == 2
    assert {r.gram for r in grams.char_grams(df.where("id = 1"), ["id"], max_n=1).collect()} == {" ", "a", "b", "\t", "\n"}


def test_pruning_settles_ties(spark):
    df = spark.createDataFrame([("p", 1, g, c) for g, c in (("41", 5), ("42", 5), ("43", 5), ("44", 9))] + [("p", 2, "4142", 5)], "pair string, n int, gram string, cnt long")
    got = models.prune(df, 3, ["pair"]).orderBy("rank").collect()
    assert [r.gram for r in got] == ["44", "41", "42"] and sum(r.prob for r in got) == pytest.approx(1)
    assert models.prune(df, 99, ["pair"], "all").agg(F.sum("prob")).first()[0] == pytest.approx(1)
    order = {r.n: r.s for r in models.prune(df, 99, ["pair"], "order").groupBy("n").agg(F.sum("prob").alias("s")).collect()}
    assert order == {1: pytest.approx(1), 2: pytest.approx(1)}


def test_misread_utf8(spark):
    df = spark.createDataFrame([(b"a\xe9b",)], "b binary")
    assert df.select(encodings.assume_utf8(F.col("b"))).first()[0] == "a�b"


def test_encodings_round_trip(spark, docs):
    coded = encodings.encoded_docs(docs)
    assert sorted({r.pair for r in coded.select("pair").distinct().collect()}) == encodings.PAIRS
    back = coded.where("enc <> 'roman7'").join(docs.select("doc_id", "text"), "doc_id").select((encodings.decode_as(F.col("bytes"), F.col("enc")) == F.col("text")).alias("same"))
    assert back.where("NOT same").count() == 0
    by_codec = docs.select("text", encodings.decode_with(encodings.encode_with(F.col("text"), "cp1252"), "cp1252").alias("t"))
    assert by_codec.where("text <> t").count() == 0
    odd = spark.createDataFrame([("漢é",)], "text string").select(encodings.latin1(F.col("text")), encodings.romanised(F.col("text"))).first()
    assert odd[0] == b"?\xe9" and odd[1] == b"?e1"


@pytest.mark.parametrize("data, want", [(b"\xef\xbb\xbfabc", "utf-8-bom"), ("aé b".encode("utf-16-le"), "utf-16le"), ("aé b".encode("utf-16-be"), "utf-16be"), (b"abc", "ascii"), ("é".encode(), "utf-8"), (b"a\xe9b", "none"), (b"", "ascii")])
def test_unicode_rules(spark, data, want):
    df = spark.createDataFrame([(data,)], "b binary")
    assert df.select(encodings.unicode_evidence(F.col("b"))).first()[0] == want


@pytest.mark.parametrize("name", MEASURES)
def test_kernel_equals_plan(docs, trained, name):
    tests = docs.where("doc_id % 3 = 0").select(F.col("doc_id").cast("string").alias("test_id"), F.substring(F.encode("text", "utf-8"), 1, 90).alias("bytes"))
    for preset in ("robust", "shared"):
        cfg = IdentifyConfig(keep_c=200, keep_w=100, measure=name, preset=preset)
        a = {r.test_id: (r.best_pair, r.score) for r in identify.identify(tests, trained, ["test_id"], cfg, "sql").collect()}
        b = {r.test_id: (r.best_pair, r.score) for r in identify.identify(tests, trained, ["test_id"], cfg).collect()}
        assert a.keys() == b.keys()
        for k in a:
            assert a[k][1] == pytest.approx(b[k][1], abs=1e-6) and (a[k][0] == b[k][0] or name.startswith("dl"))


def test_answers(spark, trained):
    assert identify.identify_text(spark, TEXTS["de"], trained) == "de::utf-8"
    assert identify.identify_text(spark, TEXTS["fr"].encode("utf-16-le"), trained) == "fr::utf-16le"
    df = spark.createDataFrame([(1, b""), (2, None), (3, TEXTS["es"].encode("latin-1"))], "id long, bytes binary")
    got = {r.id: (r.best_pair, r.status) for r in identify.identify(df, trained, ["id"]).collect()}
    assert got == {1: (None, "empty"), 2: (None, "empty"), 3: ("es::iso-8859-1", "ok")}


def test_shortlist_and_words(docs, trained):
    scorer = Scorer.collect(trained)
    data = TEXTS["en"][:40].encode()
    first = scorer.choose(data, IdentifyConfig(a=0.0, t=1))[0][0]
    assert scorer.choose(data, IdentifyConfig(t=1))[0][0] == first  # a shortlist of one leaves words no choice
    assert scorer.choose(data, IdentifyConfig(a=0.0, t=17))[0][0] == first  # nor does a weight of zero
    assert len(scorer.choose(data, IdentifyConfig(t=17))) == 17
    # words of the shortlist alone give what words of all pairs would
    c, short = scorer.similarities(data, "mce", "robust"), np.array([0, 3, 9])
    every = scorer.word_similarities(data, c, np.arange(17), "mce", "robust")
    assert np.allclose(scorer.word_similarities(data, c, short, "mce", "robust"), every[short], rtol=0, atol=1e-12)


@pytest.mark.parametrize("name", MEASURES)
def test_only_the_sums_that_a_measure_reads(trained, name):
    scorer = Scorer.collect(trained)
    data = TEXTS["fr"][:300].encode("latin-1")
    for preset in ("robust", "shared"):
        whole = scorer.values(scorer.byte_sums(data), name, preset, scorer.cfg.keep_c, scorer.byte)
        assert np.allclose(scorer.similarities(data, name, preset), whole, rtol=0, atol=1e-9, equal_nan=True)


@pytest.mark.parametrize("keep", [1, 7, 40, 1000])
def test_pruning_without_ranks_keeps_the_same(keep):
    rng = np.random.default_rng(keep)
    keys = np.unique(rng.integers(0, 1 << 40, 300)) | (1 << 56)
    counts = rng.integers(1, 6, len(keys))
    for base in ("retained", "all", "order"):
        one, two = (dict(zip(*kernel.pruned(keys, counts, keep, base, ranks)[:2])) for ranks in (True, False))
        assert one == pytest.approx(two) and len(one) == min(keep, len(keys))


@pytest.mark.parametrize("unit", ["byte", "char"])
@pytest.mark.parametrize("prob_base", ["retained", "all", "order"])
def test_kernel_equals_plan(spark, docs, unit, prob_base):
    cfg = IdentifyConfig(unit=unit, prob_base=prob_base, keep_c=120, keep_w=40)
    m = models.train(encodings.encoded_docs(docs, ["utf-8", "iso-8859-1"]), cfg)
    m = models.ModelSet(m.byte.persist(), m.word.persist(), cfg)
    tests = spark.createDataFrame([(k, t[:200].encode(e)) for k, t in TEXTS.items() for e in ("utf-8", "latin-1")][::2] + [("x", b"q")], "test_id string, bytes binary")
    plan = {r.test_id: (r.best_pair, r.score) for r in identify.identify(tests, m, ["test_id"], engine="sql").collect()}
    got = {r.test_id: (r.best_pair, r.score) for r in identify.identify(tests, m, ["test_id"]).collect()}
    assert plan.keys() == got.keys() and all(got[k][0] == v[0] and abs(got[k][1] - v[1]) < 1e-6 for k, v in plan.items())


def test_word_reading_guessed_reads_the_guessed_encoding(docs):
    cfg = IdentifyConfig(word_reading="guessed")
    m = models.train(encodings.encoded_docs(docs), cfg)
    scorer = Scorer.collect(m)
    for enc in ("utf-8", "iso-8859-1", "utf-16le", "font8"):
        data = encodings.encode_bytes(TEXTS["es"], enc)
        c = scorer.similarities(data, "mce", "robust")
        assert scorer.read(data, c, "mce", "robust") == TEXTS["es"]


def test_large_cuts_prune_before_the_shuffle(spark, docs):
    counts = models.byte_counts(encodings.encoded_docs(docs, ["utf-8"]))
    plan = models.prune(counts, 3000, ["pair"])._jdf.queryExecution().toString()
    assert "WindowGroupLimit" in plan


def test_clashing_id_columns_are_refused(spark, trained):
    with pytest.raises(ValueError, match="score"):
        identify.identify(spark.createDataFrame([(1, b"abc")], "score long, bytes binary"), trained, ["score"])


def test_known_side_and_files(spark, docs, trained, tmp_path):
    coded = encodings.encoded_docs(docs).select("doc_id", "pair", "lang", "enc", F.substring("bytes", 1, 30).alias("bytes"))
    scorer = Scorer.collect(trained)
    free = kernel.identify(coded, scorer, ["doc_id", "pair"])
    lang = kernel.identify(coded, scorer, ["doc_id", "pair"], known_lang="lang")
    right = lambda df: df.where("best_pair = pair").count()
    assert right(lang) >= right(free) and lang.where("split(pair, '::')[0] <> lang").count() == 0
    for lang_, t in TEXTS.items():
        (tmp_path / f"{lang_}.txt").write_bytes(t.encode())
    found = {r.path.rsplit("/", 1)[1][:2]: r.lang for r in identify.identify_files(spark, f"{tmp_path}/*.txt", trained).collect()}
    assert found == {k: k for k in TEXTS}


def test_plans(spark, docs, trained):
    tests = docs.select(F.col("doc_id").alias("test_id"), F.encode("text", "utf-8").alias("bytes"))
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    narrow = plan(identify.identify(tests, trained, ["test_id"]))
    assert "Exchange" not in narrow and "MapInArrow" in narrow
    whole = plan(identify.identify(tests, trained, ["test_id"], IdentifyConfig(keep_c=200, keep_w=100), "sql"))
    byte_only = plan(identify.identify(tests, trained, ["test_id"], IdentifyConfig(keep_c=200, keep_w=100, a=0.0), "sql"))
    assert "BroadcastHashJoin" in whole and "WindowGroupLimit" in whole and len(byte_only) < len(whole)
    assert "make_valid_utf8" not in byte_only.lower() and "validutf8" not in byte_only.lower()


def test_change_store_merge(spark, docs, trained, tmp_path):
    models.save(trained, f"{tmp_path}/store")
    back = models.load(spark, f"{tmp_path}/store", trained.cfg)
    cols = ["pair", "n", "gram", "cnt", "prob", "logp", "rank"]
    assert sorted(map(tuple, back.byte.select(cols).collect())) == sorted(map(tuple, trained.byte.select(cols).collect()))
    models.save(trained, f"{tmp_path}/text", "text")
    text = models.load(spark, f"{tmp_path}/text", trained.cfg, "text")
    lost = trained.byte.join(text.byte, ["pair", "gram"], "left_anti").groupBy("pair").count().collect()
    assert {r.pair for r in lost} >= {"de::iso-8859-1", "fr::font8"} and "en::utf-8" not in {r.pair for r in lost if r["count"] > 5}
    new = spark.createDataFrame([("it::utf-8", b"il gatto era seduto sul tappeto")], "pair string, bytes binary")
    more = models.add_pair(trained, new)
    assert set(more.pairs()) == {*encodings.PAIRS, "it::utf-8"}
    rows = docs.select(F.col("lang").alias("pair"), F.encode("text", "utf-8").alias("bytes"), "doc_id")
    a, b = (models.byte_counts(rows.where(f"doc_id % 2 = {i}").select("pair", "bytes")) for i in (0, 1))
    whole = models.byte_counts(rows.select("pair", "bytes"))
    assert models.merge_counts(a, b).exceptAll(whole).isEmpty() and whole.exceptAll(models.merge_counts(a, b)).isEmpty()


def test_fragments_and_leaks(spark):
    df = spark.createDataFrame([(1, "p", bytes(range(25)))], "doc_id long, pair string, bytes binary")
    got = {(r.size, r.frag_no): r.bytes for r in splits.fragments(df, (10, 0)).collect()}
    assert got == {(10, 0): bytes(range(10)), (10, 1): bytes(range(10, 20)), (0, 0): bytes(range(25))}
    assert splits.fragments(df, (10,), "keep").count() == 3
    t = spark.createDataFrame([(1, "a"), (2, "b")], "doc_id long, text string")
    assert [r.doc_id for r in splits.without_leaks(t, t.where("doc_id = 1")).collect()] == [2]


def test_spans_and_declarations(spark, trained):
    page = (TEXTS["fr"] * 5 + " " + TEXTS["es"] * 5).encode()
    df = spark.createDataFrame([(1, page), (2, TEXTS["en"].encode()), (3, None)], "page_id long, bytes binary")
    got = enhance.spans(df, trained).orderBy("page_id", "start").collect()
    mine = [r for r in got if r.page_id == 1]
    assert mine[0].start == 0 and mine[-1].end == len(page) and mine[0].pair[:2] == "fr" and mine[-1].pair[:2] == "es"
    assert all(a.end == b.start for a, b in zip(mine, mine[1:]))
    html = '<html lang="FR"><head><meta charset="utf-8"><style>x</style></head><body>a&amp;b<script>1</script> <b>c</b></body></html>'
    row = spark.createDataFrame([(html,)], "html string").select(enhance.visible_text(F.col("html")), *enhance.declared(F.col("html"))).first()
    assert tuple(row) == ("a&b c", "fr", "utf-8")
    res = spark.createDataFrame([("de", "x", 10.0, 0.1, "fr"), ("de", "x", 10.0, 5.0, "fr")], "lang string, enc string, score double, margin double, declared_lang string")
    assert [(r.final_lang, r.why) for r in enhance.with_declared(res).collect()] == [("fr", "declared"), ("de", "scored")]


def test_cascade_keeps_scores(spark):
    rows = [("fr", "iso-8859-1", "é".encode(), "de"), (None, None, b"abc", "de"), ("en", "font8", b"a\xe9", "")]
    df = spark.createDataFrame(rows, "lang string, enc string, bytes binary, declared_lang string")
    got = [(r.final_lang, r.final_enc, tuple(r.why)) for r in enhance.cascade(df).collect()]
    assert got == [("fr", "utf-8", ("rule", "score")), ("de", "utf-8", ("score", "declared")), ("en", "font8", ("score", "score"))]


def test_tuning(spark, docs):
    coded = encodings.encoded_docs(docs)
    byte, word = models.byte_counts(coded), models.word_counts(coded.select("pair", encodings.assume_utf8(F.col("bytes")).alias("text")))
    got = tune.tune(byte, word, splits.fragments(coded, (40,)), [IdentifyConfig(), IdentifyConfig(max_n=1)], [(0.0, 1), (1.0, 5)]).collect()
    assert len(got) == 4 and max(r.cn for r in got) > 80
    c, w = tune.em_weights(spark.createDataFrame([(0.9, 0.2), (0.8, 0.3)], "pc double, pw double"))
    assert c > w and c + w == pytest.approx(1)


def test_streams_equal_batch(spark, docs, trained):
    scorer = Scorer.collect(trained)
    rows = docs.select("doc_id", F.encode("text", "utf-8").alias("bytes"))
    folder = streams.split_files(spark, rows, 3)
    source = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(folder)
    got = streams.run(streams.identify_stream(source, scorer, ["doc_id"]))
    batch = kernel.identify(rows, scorer, ["doc_id"])
    assert sorted(map(str, got.collect())) == sorted(map(str, batch.collect()))


def test_late_rows_are_dropped(spark, tmp_path):
    for i, (ts, n) in enumerate([("2024-01-01 00:01:00", 1), ("2024-01-01 02:00:00", 2), ("2024-01-01 02:01:00", 5), ("2024-01-01 00:02:00", 3), ("2024-01-01 05:00:00", 4)]):
        spark.createDataFrame([(ts, "view", n)], "ts string, event_type string, event_id int").withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.mode("append").parquet(str(tmp_path / "e"))
        import time

        time.sleep(1.1)
    schema = "ts timestamp, event_type string, event_id int"
    source = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "e"))
    got = streams.run(streams.windowed(source, "1 hour")).collect()
    assert sorted((r.start.hour, r.n) for r in got) == [(0, 1), (2, 2)]


def test_event_streams_lose_nothing(spark):
    """Files are read in order of time: no event is late, whatever the run."""
    from gramscope.operators import scalar

    sf = "/root/testdata/sf0.001"
    events = spark.read.parquet(f"{sf}/events.parquet")
    for _ in range(2):
        assert scalar.QUERIES["stream_dedup"](spark, sf).first().events == events.select("event_id").distinct().count()
    closed = scalar.QUERIES["stream_tumbling_watermark"](spark, sf).agg(F.sum("n"), F.max("start")).first()
    assert closed[0] == events.where(F.col("ts").cast("timestamp_ntz") < closed[1] + F.expr("INTERVAL 1 HOUR")).count()
