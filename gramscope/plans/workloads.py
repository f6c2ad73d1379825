"""The experiment workloads and the steps of the method as queries (spark, sf_dir) -> DataFrame, with DuckDB SQL where there is any."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import IdentifyConfig
from ..functions import batch, kernel
from ..functions.grams import byte_grams, char_grams, words
from ..functions.kernel import Scorer, confusions
from ..session import cut
from ..sources import encodings as enc
from ..sources import splits
from ..sources.readers import table, texts
from . import enhance, evaluate, experiments, identify, models, oracles, tune
from .experiments import ALL, CN, CWN, ERRORS, HIT, PRECISION, N, answers, standard, tests_of
from .measures import MEASURES, REPORTED, score_all, scores
from .models import ModelSet, totals

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
CFG = IdentifyConfig()
_KEPT: dict[tuple, object] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def kept(f):
    """Keep what a function of (spark, sf_dir, ...) makes, for this application: the experiments share models and confusions."""

    def get(spark: SparkSession, *args):
        key = f.__name__, spark.sparkContext.applicationId, *args
        if key not in _KEPT:
            _KEPT[key] = f(spark, *args)
        return _KEPT[key]

    return get


def r6(c: Column) -> Column:
    """Rounded, without negative zero."""
    return F.round(c, 6) + F.lit(0.0)


# --- shared pieces


def by_language(docs: DataFrame) -> DataFrame:
    """(pair, bytes, text) of all documents in UTF-8."""
    return docs.select(F.concat("lang", F.lit("::utf-8")).alias("pair"), F.encode("text", "utf-8").alias("bytes"), "text")


@kept
def language_models(spark: SparkSession, sf_dir: str) -> ModelSet:
    """Models of the languages in UTF-8, from all documents."""
    m = models.train(by_language(texts(spark, sf_dir)).select("pair", "bytes"), CFG)
    return ModelSet(cut(m.byte), cut(m.word), CFG)


@kept
def pair_models(spark: SparkSession, sf_dir: str) -> ModelSet:
    """Models of all language-encoding pairs, from the training documents."""
    train, _ = splits.split(texts(spark, sf_dir))
    m = models.train_encoded(train, CFG)
    return ModelSet(cut(m.byte), cut(m.word), CFG)


@kept
def pair_scorer(spark: SparkSession, sf_dir: str) -> Scorer:
    return Scorer.collect(pair_models(spark, sf_dir))


@kept
def language_scorer(spark: SparkSession, sf_dir: str) -> Scorer:
    return Scorer.collect(language_models(spark, sf_dir))


def test_fragments(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = splits.SIZES) -> DataFrame:
    _, test = splits.split(texts(spark, sf_dir))
    return splits.fragments(enc.encoded_docs(test), sizes).repartition(spark.sparkContext.defaultParallelism * 4)


def _confusions(spark: SparkSession, sf_dir: str, names: list[str]) -> DataFrame:
    """Both presets, every size, without and with words, in one pass; texts are cut in the tasks."""
    _, test = splits.split(table(spark, sf_dir, "documents"))
    return cut(batch.confusions(test, splits.SIZES, pair_scorer(spark, sf_dir), names, ("robust", "shared")).drop("variant"))


@kept
def all_confusions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every measure."""
    return _confusions(spark, sf_dir, ALL)


@kept
def reported_confusions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The measures that were reported, from those of all where they are kept."""
    if ("all_confusions", spark.sparkContext.applicationId, sf_dir) in _KEPT:
        return all_confusions(spark, sf_dir).where(F.col("measure").isin(*REPORTED))
    return _confusions(spark, sf_dir, list(REPORTED))


def mce_confusions(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = splits.SIZES, scorer: Scorer | None = None, limits: dict | None = None) -> DataFrame:
    """The default measure alone, by variant where there are limits; texts are cut in the tasks."""
    _, test = splits.split(table(spark, sf_dir, "documents"))
    return batch.confusions(test, sizes, scorer or pair_scorer(spark, sf_dir), ["mce"], ("robust",), limits)


@kept
def default_confusions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cut(mce_confusions(spark, sf_dir))


def precisions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return evaluate.precision(all_confusions(spark, sf_dir), ["preset", "measure", "size"])


def benchmark_tests(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "benchmark").select(F.col("item_id").cast("string").alias("test_id"), F.encode("text", "utf-8").alias("bytes"))


@kept
def byte_sums(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sums of all benchmark texts and language models."""
    return cut(identify.accumulate(identify.test_models(benchmark_tests(spark, sf_dir), CFG), language_models(spark, sf_dir).byte))


@kept
def word_sums(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cut(identify.accumulate(identify.test_word_models(benchmark_tests(spark, sf_dir), CFG), language_models(spark, sf_dir).word))


DOCS = "(SELECT lang || '::utf-8' AS pair, text FROM documents)"
TESTS = "(SELECT item_id::VARCHAR AS test_id, text FROM benchmark)"
BYTE_COUNTS = oracles.counts(oracles.byte_grams(DOCS, "pair"), "pair")
WORD_COUNTS = oracles.counts(oracles.word_grams(DOCS, "pair"), "pair")
BYTE_MODELS = oracles.models(BYTE_COUNTS, "pair", CFG.keep_c)
WORD_MODELS = oracles.models(WORD_COUNTS, "pair", CFG.keep_w, order="hex(encode(gram))")
TEST_MODELS = oracles.models(oracles.counts(oracles.byte_grams(TESTS, "test_id"), "test_id"), "test_id", CFG.keep_c)
TEST_WORDS = oracles.models(oracles.counts(oracles.word_grams(TESTS, "test_id"), "test_id"), "test_id", CFG.keep_w, order="hex(encode(gram))")
SCORED = f"WITH {oracles.accumulated(TEST_MODELS, BYTE_MODELS)}"


# --- steps of the method


@query("byte_gram_counts", BYTE_COUNTS)
def _(spark, sf_dir):
    return models.byte_counts(by_language(texts(spark, sf_dir)))


@query("byte_gram_counts_declared", oracles.counts(oracles.byte_grams("(SELECT role, text FROM conversations)", "role"), "role"))
def _(spark, sf_dir):
    rows = texts(spark, sf_dir, "conversations").select("role", F.encode("text", "utf-8").alias("bytes"))
    return models.count_grams(byte_grams(rows, ["role"]), ["role"])


@query("word_gram_counts", WORD_COUNTS)
def _(spark, sf_dir):
    return models.word_counts(by_language(texts(spark, sf_dir)))


@query("char_gram_counts", oracles.counts(oracles.char_grams("(SELECT role, text FROM conversations)", "role"), "role"))
def _(spark, sf_dir):
    return models.count_grams(char_grams(texts(spark, sf_dir, "conversations"), ["role"]), ["role"])


@query("train_counts", oracles.counts(oracles.byte_grams("(SELECT lang || '::utf-8' AS pair, text FROM documents WHERE doc_id % 5 <> 0)", "pair"), "pair"))
def _(spark, sf_dir):
    return models.byte_counts(by_language(splits.split(texts(spark, sf_dir))[0]))


@query("merged_counts", BYTE_COUNTS)
def _(spark, sf_dir):
    """Counts of the two parts of the split, trained apart and merged, equal those of the whole."""
    a, b = splits.split(texts(spark, sf_dir))
    return models.merge_counts(models.byte_counts(by_language(a)), models.byte_counts(by_language(b)))


def _rounded(m: DataFrame, keys: list[str]) -> DataFrame:
    return m.select(*keys, "n", "gram", "cnt", r6(F.col("prob")).alias("prob"), r6(F.col("logp")).alias("logp"), "rank")


def _rounded_sql(m: str, key: str = "pair") -> str:
    return f"SELECT {key}, n, gram, cnt, round(prob, 6) + 0.0 AS prob, round(logp, 6) + 0.0 AS logp, rank FROM ({m})"


@query("pruned_models", _rounded_sql(BYTE_MODELS))
def _(spark, sf_dir):
    return _rounded(language_models(spark, sf_dir).byte, ["pair"])


@query("word_models", _rounded_sql(WORD_MODELS))
def _(spark, sf_dir):
    return _rounded(language_models(spark, sf_dir).word, ["pair"])


_MISREAD = "(SELECT lang || '::iso-8859-1' AS pair, regexp_replace(text, '[\u0080-ÿ]', chr(65533), 'g') AS text FROM documents WHERE lang <> 'en')"


@query("word_models_misread", _rounded_sql(oracles.models(oracles.counts(oracles.word_grams(_MISREAD, "pair"), "pair"), "pair", CFG.keep_w, order="hex(encode(gram))")))
def _(spark, sf_dir):
    """Word models of ISO-8859-1 texts read as if they were UTF-8."""
    m = models.train(enc.encoded_docs(texts(spark, sf_dir), ["iso-8859-1"]), CFG)
    return _rounded(m.word, ["pair"])


@query("word_models_decoded", _rounded_sql(oracles.models(oracles.counts(oracles.word_grams("(SELECT lang || '::' || enc AS pair, text FROM documents, (SELECT unnest(['iso-8859-1', 'font8', 'utf-16le']) AS enc) WHERE lang <> 'en' OR enc = 'utf-16le')", "pair"), "pair"), "pair", CFG.keep_w, order="hex(encode(gram))")))
def _(spark, sf_dir):
    """Word models of texts decoded by the encoding known or guessed: they equal those of the texts."""
    rows = enc.encoded_docs(texts(spark, sf_dir), ["iso-8859-1", "font8", "utf-16le"]).select("pair", enc.decode_as(F.col("bytes"), F.col("enc")).alias("text"))
    return _rounded(models.prune(models.word_counts(rows, "pair", CFG.max_w), CFG.keep_w, ["pair"], order=models.hex_order(F.col("gram"))), ["pair"])


for _base in ("all", "order"):

    @query(f"prob_base_{_base}", _rounded_sql(oracles.models(BYTE_COUNTS, "pair", CFG.keep_c, _base)))
    def _(spark, sf_dir, base=_base):
        return _rounded(models.prune(models.byte_counts(by_language(texts(spark, sf_dir))), CFG.keep_c, ["pair"], base), ["pair"])


@query("model_totals", f"SELECT pair, n, round(s, 6) AS s, round(k, 6) AS k, round(h, 6) AS h, cnt FROM ({oracles.totals(BYTE_MODELS, 'pair')})")
def _(spark, sf_dir):
    return totals(language_models(spark, sf_dir).byte, ["pair"]).select("pair", "n", *[r6(F.col(c)).alias(c) for c in ("s", "k", "h")], "cnt")


@query("model_ranks", f"SELECT pair, gram, rank FROM ({BYTE_MODELS})")
def _(spark, sf_dir):
    return language_models(spark, sf_dir).byte.select("pair", "gram", "rank")


@query("model_bytes", f"SELECT pair, sum(len(gram) // 2 + 12)::BIGINT AS bytes FROM ({BYTE_MODELS}) GROUP BY 1")
def _(spark, sf_dir):
    return models.model_bytes(language_models(spark, sf_dir).byte)


@query("test_models", _rounded_sql(TEST_MODELS, "test_id"))
def _(spark, sf_dir):
    return _rounded(identify.test_models(benchmark_tests(spark, sf_dir), CFG), ["test_id"])


for _name in MEASURES:
    for _preset in ("robust", "shared"):

        @query(f"scores_{_name}_{_preset}", f"{SCORED} SELECT test_id, pair, round({oracles.formula(_name, _preset, CFG.keep_c)}, 6) + 0.0 AS score FROM z")
        def _(spark, sf_dir, name=_name, preset=_preset):
            return scores(byte_sums(spark, sf_dir), [name], preset, CFG).select("test_id", "pair", r6(F.col(name)).alias("score"))


@query("score_all", f"{SCORED} SELECT test_id, pair, {oracles.all_formulas('robust', CFG.keep_c)} FROM z")
def _(spark, sf_dir):
    """All measures from one join and one aggregate."""
    return scores(byte_sums(spark, sf_dir), list(MEASURES), "robust", CFG).select("test_id", "pair", *[r6(F.col(n)).alias(n) for n in MEASURES])


_CN = f"{SCORED}, c AS (SELECT test_id, pair, {oracles.formula('mce', 'robust', CFG.keep_c)} AS sim_c FROM z), s AS (SELECT *, row_number() OVER (PARTITION BY test_id ORDER BY {oracles.best_first('sim_c', 'mce', 'robust')})::INTEGER AS pos FROM c)"


def _sims(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scores(byte_sums(spark, sf_dir), ["mce"], "robust", CFG).withColumnRenamed("mce", "sim_c")


for _t in (2, 5):

    @query(f"shortlist_top{_t}", f"{_CN} SELECT test_id, pair, pos, round(sim_c, 6) AS sim_c FROM s WHERE pos <= {_t}")
    def _(spark, sf_dir, t=_t):
        return identify.shortlist(_sims(spark, sf_dir), IdentifyConfig(t=t)).select("test_id", "pair", "pos", F.round("sim_c", 6).alias("sim_c"))


def _combined_sql(tail: str) -> str:
    words_ = oracles.accumulated(TEST_WORDS, WORD_MODELS)
    byte = f"({_CN} SELECT test_id, pair, sim_c FROM s WHERE pos <= {CFG.t})"
    word = f"(WITH {words_} SELECT test_id, pair, {oracles.formula('mce', 'robust', CFG.keep_w)} AS sim_w FROM z)"
    return f"WITH b AS (SELECT b.test_id, b.pair, sim_c, coalesce(sim_w, 0) AS sim_w, sim_c + coalesce(sim_w, 0) AS score FROM {byte} b LEFT JOIN {word} w USING (test_id, pair)) {tail}"


def _rescored(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = scores(word_sums(spark, sf_dir), ["mce"], "robust", CFG, CFG.keep_w).withColumnRenamed("mce", "sim_w")
    return identify.rescore(identify.shortlist(_sims(spark, sf_dir), CFG), w, CFG)


@query("combined_score", _combined_sql("SELECT test_id, pair, round(sim_c, 6) AS sim_c, round(sim_w, 6) AS sim_w, round(score, 6) AS score FROM b"))
def _(spark, sf_dir):
    return _rescored(spark, sf_dir).select("test_id", "pair", *[F.round(c, 6).alias(c) for c in ("sim_c", "sim_w", "score")])


_DECIDE = f"SELECT test_id, pair AS best_pair, round(score, 6) AS score FROM (SELECT *, row_number() OVER (PARTITION BY test_id ORDER BY {oracles.best_first('score', 'mce', 'robust')}) AS pos FROM b) WHERE pos = 1"


@query("decide_mce", _combined_sql(_DECIDE))
def _(spark, sf_dir):
    return identify.decide(_rescored(spark, sf_dir), CFG).select("test_id", "best_pair", F.round("score", 6).alias("score"))


@query("identify_cn", f"{_CN} SELECT test_id, pair AS best_pair, round(sim_c, 6) AS score FROM s WHERE pos = 1")
def _(spark, sf_dir):
    """All benchmark texts by byte models alone, with the kernel."""
    found = kernel.identify(benchmark_tests(spark, sf_dir), language_scorer(spark, sf_dir), ["test_id"], cfg=IdentifyConfig(a=0.0))
    return found.select("test_id", "best_pair", F.round("score", 6).alias("score"))


@query("identify_cwn", _combined_sql(_DECIDE))
def _(spark, sf_dir):
    found = kernel.identify(benchmark_tests(spark, sf_dir), language_scorer(spark, sf_dir), ["test_id"])
    return found.select("test_id", "best_pair", F.round("score", 6).alias("score"))


@query("identify_sql", _combined_sql(_DECIDE))
def _(spark, sf_dir):
    """The same as one relational plan."""
    return identify.identify_sql(benchmark_tests(spark, sf_dir), language_models(spark, sf_dir)).select("test_id", "best_pair", F.round("score", 6).alias("score"))


_WHOLE = oracles.accumulated(
    oracles.models(oracles.counts(oracles.byte_grams("(SELECT doc_id::VARCHAR AS test_id, text FROM documents WHERE doc_id % 5 = 0)", "test_id"), "test_id"), "test_id", CFG.keep_c),
    oracles.models(oracles.counts(oracles.byte_grams("(SELECT lang || '::utf-8' AS pair, text FROM documents WHERE doc_id % 5 <> 0)", "pair"), "pair"), "pair", CFG.keep_c),
)


def _best_sql(name: str) -> str:
    return f"SELECT test_id, '{name}' AS measure, pair FROM (SELECT *, row_number() OVER (PARTITION BY test_id ORDER BY {oracles.best_first(oracles.formula(name, 'robust', CFG.keep_c), name, 'robust')}) AS pos FROM z) WHERE pos = 1"


@query(
    "precision_whole_docs",
    f"WITH {_WHOLE}, best AS ({' UNION ALL '.join(_best_sql(n) for n in REPORTED)}) SELECT measure, round(100 * avg((b.pair = d.lang || '::utf-8')::INTEGER::DOUBLE), 4) AS cn, count(*) AS tests FROM best b JOIN documents d ON d.doc_id::VARCHAR = b.test_id GROUP BY 1",
)
def _(spark, sf_dir):
    """Precision of the reported measures on all test documents, whole, against language models from all training documents."""
    train, test = splits.split(texts(spark, sf_dir))
    m = models.train(by_language(train).select("pair", "bytes"), CFG, words=False)
    found = confusions(by_language(test).select("pair", F.lit(0).alias("size"), "bytes"), Scorer.collect(m), list(REPORTED), ("robust",))
    return evaluate.precision(found, ["measure"]).select("measure", "cn", "tests")


# --- data set


_PAIRS_SQL = " UNION ALL ".join(f"SELECT '{lang}' AS lang, '{e}' AS enc" for e, langs in enc.LANGUAGES.items() for lang in langs)
_ACCENTED = "".join(enc.ACCENTS)


@query(
    "dataset_profile",
    f"""SELECT d.lang || '::' || enc AS pair, count(*) AS docs, sum(CASE enc WHEN 'utf-8' THEN octet_length(encode(text)) WHEN 'utf-16le' THEN 2 * length(text)
    WHEN 'roman7' THEN length(text) + length(regexp_replace(text, '[^{_ACCENTED}]', '', 'g')) ELSE length(text) END)::BIGINT AS n_bytes FROM documents d JOIN ({_PAIRS_SQL}) p ON d.lang = p.lang GROUP BY 1""",
)
def _(spark, sf_dir):
    return evaluate.training_profile(enc.encoded_docs(texts(spark, sf_dir)))


@query("text_profile", "SELECT lang, count(*) AS docs, sum(length(text))::BIGINT AS chars, sum(len(list_filter(regexp_split_to_array(text, '[ \\t\\r\\n]+'), lambda w: w <> '')))::BIGINT AS words, min(length(text))::INTEGER AS min_chars, max(length(text))::INTEGER AS max_chars, round(avg(length(text)), 6) AS avg_chars FROM documents GROUP BY 1")
def _(spark, sf_dir):
    return evaluate.text_profile(texts(spark, sf_dir))


@query("ambiguity_counts", f"WITH p AS (SELECT DISTINCT p.lang, p.enc FROM ({_PAIRS_SQL}) p JOIN documents d ON d.lang = p.lang) SELECT 'language' AS side, lang AS name, count(DISTINCT enc) AS n FROM p GROUP BY 2 UNION ALL SELECT 'encoding', enc, count(DISTINCT lang) FROM p GROUP BY 2")
def _(spark, sf_dir):
    return evaluate.ambiguity(enc.encoded_docs(texts(spark, sf_dir)).select("lang", "enc").distinct())


@query(
    "test_set_counts",
    f"""SELECT size::INTEGER AS size, sum(CASE WHEN size = 0 THEN 1 ELSE n // size END)::BIGINT AS tests FROM (SELECT CASE enc WHEN 'utf-8' THEN octet_length(encode(text)) WHEN 'utf-16le' THEN 2 * length(text)
    WHEN 'roman7' THEN length(text) + length(regexp_replace(text, '[^{_ACCENTED}]', '', 'g')) ELSE length(text) END AS n FROM documents d JOIN ({_PAIRS_SQL}) p ON d.lang = p.lang WHERE doc_id % 5 = 0), (SELECT unnest({[20, *splits.SIZES]}) AS size) GROUP BY 1""",
)
def _(spark, sf_dir):
    return test_fragments(spark, sf_dir, (20, *splits.SIZES)).groupBy("size").agg(F.count("*").alias("tests"))


@query("duplicate_leak", "SELECT count(*) AS tests, count(*) FILTER (WHERE EXISTS (SELECT 1 FROM documents t WHERE t.doc_id % 5 <> 0 AND t.text = d.text)) AS leaked FROM documents d WHERE doc_id % 5 = 0")
def _(spark, sf_dir):
    train, test = splits.split(table(spark, sf_dir, "documents"))
    clean = splits.without_leaks(test, train)
    return test.agg(F.count("*").alias("tests")).crossJoin(clean.agg(F.count("*").alias("clean"))).select("tests", (F.col("tests") - F.col("clean")).alias("leaked"))


_LEAKED = "EXISTS (SELECT 1 FROM documents t WHERE t.doc_id % 5 <> 0 AND t.text = d.text)"
_CLEAN = f"(SELECT doc_id, lang, text FROM documents d WHERE doc_id % 5 = 0 AND NOT {_LEAKED})"


@query("precision_without_leaks", f"WITH {answers(experiments.TRAIN, experiments.fragments(f'({experiments.encoded(_CLEAN)})', splits.SIZES), REPORTED)} {PRECISION}")
def _(spark, sf_dir):
    """Precision over test documents that training doesn't hold too."""
    train, test = splits.split(texts(spark, sf_dir))
    pieces = splits.fragments(enc.encoded_docs(splits.without_leaks(test, train)), splits.SIZES).repartition(spark.sparkContext.defaultParallelism * 4)
    return evaluate.precision(confusions(pieces, pair_scorer(spark, sf_dir), list(REPORTED)), ["preset", "measure", "size"])


@query("pair_profile", f"""SELECT pair, count(*) AS docs, sum(len(hx) // 2)::BIGINT AS n_bytes, sum(length(text))::BIGINT AS chars, sum({experiments._WORDS})::BIGINT AS words, min(length(text))::INTEGER AS min_chars, max(length(text))::INTEGER AS max_chars, round(avg(length(text)), 6) AS avg_chars
    FROM ({experiments.TRAIN}) JOIN (SELECT doc_id, text FROM documents) USING (doc_id) GROUP BY 1""")
def _(spark, sf_dir):
    """Training text of each pair: documents, bytes, characters, words, the shortest, longest and mean."""
    train, _ = splits.split(texts(spark, sf_dir))
    sizes = train.select("doc_id", F.length("text").alias("c"), F.size(words(F.col("text"))).alias("w"))
    rows = enc.encoded_docs(train).join(sizes, "doc_id")
    return rows.groupBy("pair").agg(
        F.count("*").alias("docs"), F.sum(F.octet_length("bytes")).alias("n_bytes"), F.sum("c").alias("chars"), F.sum("w").alias("words"),
        F.min("c").alias("min_chars"), F.max("c").alias("max_chars"), F.round(F.avg("c"), 6).alias("avg_chars"),
    )


# --- the evaluation proper


@query("precision_cn", standard(ALL, ("robust", "shared"), f"SELECT preset, measure, size, {CN} AS cn, {N} AS tests FROM confusion GROUP BY 1, 2, 3", words=False))
def _(spark, sf_dir):
    return precisions(spark, sf_dir).select("preset", "measure", "size", "cn", "tests")


@query("precision_cwn", standard(ALL, ("robust", "shared"), f"SELECT preset, measure, size, {CWN} AS cwn, {HIT} AS hit, {N} AS tests FROM confusion GROUP BY 1, 2, 3"))
def _(spark, sf_dir):
    return precisions(spark, sf_dir).select("preset", "measure", "size", "cwn", "hit", "tests")


@query("precision_by_size", standard(["mce"], ("robust",), f"SELECT size, {CN} AS cn, {CWN} AS cwn, {HIT} AS hit, {N} AS tests FROM confusion GROUP BY 1", (20, *splits.SIZES)))
def _(spark, sf_dir):
    """Precision of the default measure by size, without and with words, down to 20 bytes."""
    return evaluate.precision(mce_confusions(spark, sf_dir, (20, *splits.SIZES)), ["size"])


@query("confusions", standard(ALL, ("robust", "shared"), f"SELECT size, pair, measure, preset, 1.0::DOUBLE AS a, 5::INTEGER AS t, cn, cwn, short, n FROM confusion"))
def _(spark, sf_dir):
    return all_confusions(spark, sf_dir)


_ACROSS = ", ".join(f"max(CASE WHEN measure = '{n}' THEN v END) AS {n}" for n in REPORTED)


@query("precision_table", standard(list(REPORTED), ("robust", "shared"), f"SELECT preset, size, words, {_ACROSS} FROM (SELECT preset, size, measure, unnest(['CN', 'CWN']) AS words, unnest([cn, cwn]) AS v FROM ({PRECISION})) GROUP BY 1, 2, 3"))
def _(spark, sf_dir):
    """Sizes down, the reported measures across, without and with words, in both presets. Out-of-rank with the penalty for absent
    grams is the column ct of ``robust``; ``shared`` leaves them out, so there a large distance means many shared grams."""
    found = evaluate.precision(reported_confusions(spark, sf_dir), ["preset", "measure", "size"])
    long = found.select("preset", "size", "measure", F.inline(F.array(F.struct(F.lit("CN").alias("words"), F.col("cn").alias("v")), F.struct(F.lit("CWN").alias("words"), F.col("cwn").alias("v")))))
    return long.groupBy("preset", "size", "words").pivot("measure", list(REPORTED)).agg(F.first("v"))


@query("error_details", standard(["mce"], ("robust",), ERRORS))
def _(spark, sf_dir):
    return evaluate.errors(default_confusions(spark, sf_dir))


@query("error_kinds", standard(["mce"], ("robust",), f"SELECT sum(CASE WHEN split_part(pair, '::', 2) = split_part(answer, '::', 2) THEN errors ELSE 0 END)::BIGINT AS same_encoding, sum(CASE WHEN split_part(pair, '::', 1) = split_part(answer, '::', 1) THEN errors ELSE 0 END)::BIGINT AS same_language, sum(errors)::BIGINT AS errors FROM ({ERRORS})"))
def _(spark, sf_dir):
    return evaluate.error_kinds(evaluate.errors(default_confusions(spark, sf_dir)))


@query("confusable_groups", standard(["mce"], ("robust",), f"SELECT least(pair, answer) AS one, greatest(pair, answer) AS other, sum(errors)::BIGINT AS errors FROM ({ERRORS}) WHERE answer IS NOT NULL GROUP BY 1, 2"))
def _(spark, sf_dir):
    return evaluate.confusable(evaluate.errors(default_confusions(spark, sf_dir)))


@query("winner_by_size", standard(ALL, ("robust", "shared"), f"SELECT preset, size, measure, cn FROM (SELECT *, row_number() OVER (PARTITION BY preset, size ORDER BY cn DESC, measure) AS pos FROM ({PRECISION})) WHERE pos = 1", words=False))
def _(spark, sf_dir):
    return evaluate.winners(precisions(spark, sf_dir))


@query("size_effect", standard(ALL, ("robust", "shared"), f"SELECT preset, measure, size, cn, round(cn - lag(cn) OVER (PARTITION BY preset, measure ORDER BY CASE WHEN size = 0 THEN 1 << 30 ELSE size END), 4) + 0.0 AS change FROM ({PRECISION})", words=False))
def _(spark, sf_dir):
    return evaluate.size_effect(precisions(spark, sf_dir))


@query("word_ablation", standard(ALL, ("robust", "shared"), f"SELECT preset, measure, size, round(cwn - cn, 4) + 0.0 AS delta FROM ({PRECISION})"))
def _(spark, sf_dir):
    return evaluate.ablation(precisions(spark, sf_dir))


_PER_PAIR = """, t AS (SELECT measure, preset, pair, sum(n) AS truth, sum(CASE WHEN cn = pair THEN n ELSE 0 END) AS hits FROM confusion GROUP BY 1, 2, 3),
    s AS (SELECT measure, preset, cn AS pair, sum(n) AS said FROM confusion GROUP BY 1, 2, 3), b AS (SELECT measure, preset, pair, hits / truth AS recall, CASE WHEN coalesce(said, 0) = 0 THEN 0 ELSE hits / said END AS exact FROM t LEFT JOIN s USING (measure, preset, pair))
    SELECT measure, preset, pair, round(recall, 6) AS recall, round(exact, 6) AS exactness, round(CASE WHEN recall + exact = 0 THEN 0 ELSE 2 * recall * exact / (recall + exact) END, 6) AS f1 FROM b"""


@query("per_pair_report", standard(ALL, ("robust", "shared"), _PER_PAIR, words=False))
def _(spark, sf_dir):
    return evaluate.per_pair(all_confusions(spark, sf_dir))


@query("majority_baseline", f"WITH t AS ({tests_of(splits.SIZES)}) SELECT size, round(100.0 * max(n) / sum(n), 4) AS majority, sum(n)::BIGINT AS tests FROM (SELECT size, pair, count(*) AS n FROM t GROUP BY 1, 2) GROUP BY 1")
def _(spark, sf_dir):
    return evaluate.majority(all_confusions(spark, sf_dir))


_SIDE = "split_part(z.pair, '::', {0}) = split_part(t.pair, '::', {0})"
_KNOWN = {"nothing": "true", "language": _SIDE.format(1), "encoding": _SIDE.format(2)}


KNOWN = {"nothing": None, "language": lambda truth, model: truth.partition("::")[0] == model.partition("::")[0], "encoding": lambda truth, model: truth.partition("::")[2] == model.partition("::")[2]}


@query("known_one_side", f"WITH {answers(experiments.TRAIN, tests_of(splits.SIZES), ['mce'], ('robust',), limits=_KNOWN)} SELECT variant AS known, size, {CWN} AS precision, {N} AS tests FROM confusion GROUP BY 1, 2")
def _(spark, sf_dir):
    """Precision by size with nothing, the language, or the encoding known."""
    found = mce_confusions(spark, sf_dir, limits=KNOWN)
    return evaluate.precision(found, ["variant", "size"]).select(F.col("variant").alias("known"), "size", F.col("cwn").alias("precision"), "tests")


@kept
def unpruned(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Counts of all pairs from training documents outside the validation fold."""
    train = texts(spark, sf_dir).where("doc_id % 5 > 1")
    coded = enc.encoded_docs(train)
    return cut(models.byte_counts(coded, "pair", 5)), cut(models.word_counts(coded.select("pair", enc.assume_utf8(F.col("bytes")).alias("text"))))


def validation(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...]) -> DataFrame:
    return splits.fragments(enc.encoded_docs(texts(spark, sf_dir).where("doc_id % 5 = 1")), sizes).repartition(spark.sparkContext.defaultParallelism * 2)


@query("param_grid")
def _(spark, sf_dir):
    """Each knob by itself around the defaults, judged on the validation fold in fragments of 200 bytes; t and a from the same scores."""
    byte, word = unpruned(spark, sf_dir)
    valid = validation(spark, sf_dir, (200,))
    grid = [IdentifyConfig(max_n=n) for n in (1, 2, 3, 5)] + [IdentifyConfig(keep_c=n) for n in (100, 300, 3000)] + [IdentifyConfig(keep_w=100)]
    rest = tune.tune(byte, word, valid, grid)
    return tune.tune(byte, word, valid, [CFG], [(a, t) for t in (1, 2, 5, 10) for a in (0.0, 0.25, 0.5, 1.0, 2.0)]).unionByName(rest)


@query("em_weights")
def _(spark, sf_dir):
    """Weights of byte and word evidence by expectation maximisation over the benchmark's likelihoods."""
    both = _rescored(spark, sf_dir)
    w = Window.partitionBy("test_id")
    soft = lambda c: F.exp(F.col(c) - F.max(c).over(w)) / F.sum(F.exp(F.col(c) - F.max(c).over(w))).over(w)
    likely = both.select("test_id", "pair", soft("sim_c").alias("pc"), soft("sim_w").alias("pw"), F.lit("en::utf-8").alias("truth")).where("pair = truth").select("pc", "pw")
    c, v = tune.em_weights(cut(likely))
    return spark.createDataFrame([(float(c), float(v))], "byte_weight double, word_weight double")


def _trained_on(spark: SparkSession, sf_dir: str, train: DataFrame, tests: DataFrame, label: Column | None = None) -> DataFrame:
    m = models.train(train.select("pair", "bytes"), CFG)
    return evaluate.precision(confusions(tests, Scorer.collect(m), ["mce"], ("robust",)), ["size"]).select("size", "cn", "cwn", "tests")


def _limited(docs: DataFrame, n_words: int) -> DataFrame:
    """Documents of each language up to so many words of training text."""
    w = Window.partitionBy("lang").orderBy("doc_id").rowsBetween(Window.unboundedPreceding, -1)
    return docs.withColumn("upto", F.coalesce(F.sum(F.size(words(F.col("text")))).over(w), F.lit(0))).where(F.col("upto") < n_words).drop("upto")


TRAIN_WORDS = (500, 1000, 2500, 5000, 10000, 30000)
_BY_VARIANT = f"SELECT variant{{cast}} AS {{name}}, size, {CN} AS cn, {CWN} AS cwn, {N} AS tests FROM confusion GROUP BY variant, size"


@query("train_size", f"WITH {answers(experiments.variants({str(n): experiments.limited(str(n)) for n in TRAIN_WORDS}), tests_of(splits.SIZES), ['mce'], ('robust',))} " + _BY_VARIANT.format(cast="::INTEGER", name="train_words"))
def _(spark, sf_dir):
    """Precision by size against the words of training text."""
    train, _ = splits.split(texts(spark, sf_dir))
    tests, out = cut(test_fragments(spark, sf_dir)), None
    for n in TRAIN_WORDS:
        row = _trained_on(spark, sf_dir, enc.encoded_docs(_limited(train, n)), tests).withColumn("train_words", F.lit(n))
        out = row if out is None else out.unionByName(row)
    return out


@query("short_text", f"WITH {answers(experiments.TRAIN, experiments.word_pieces(), REPORTED)} SELECT preset, measure, size AS words, {CN} AS cn, {CWN} AS cwn, {HIT} AS hit, {N} AS tests FROM confusion GROUP BY 1, 2, 3")
def _(spark, sf_dir):
    """Precision on pieces of 5, 10 and 15 words."""
    _, test = splits.split(texts(spark, sf_dir))
    out = None
    for n in (5, 10, 15):
        w = words(F.col("text"))
        piece = test.withColumn("w", w).withColumn("i", F.explode(F.sequence(F.lit(0), F.floor(F.size("w") / n).cast("int")))).where((F.col("i") + 1) * n <= F.size("w"))
        rows = piece.select("doc_id", "lang", F.array_join(F.slice("w", F.col("i") * n + 1, n), " ").alias("text"))
        part = enc.encoded_docs(rows).select("pair", F.lit(n).alias("size"), "bytes")
        out = part if out is None else out.unionByName(part)
    found = confusions(out.repartition(spark.sparkContext.defaultParallelism * 2), pair_scorer(spark, sf_dir), list(REPORTED))
    return evaluate.precision(found, ["preset", "measure", "size"]).withColumnRenamed("size", "words")


@query("read_modes")
def _(spark, sf_dir):
    """Bytes as they are against text read as UTF-8 or ISO-8859-1, in training and test; models stored as Parquet against as text."""
    from ..session import shared_folder

    train, test = splits.split(texts(spark, sf_dir))
    coded, tests = enc.encoded_docs(train), cut(test_fragments(spark, sf_dir, (100,)))
    modes = {
        "binary": lambda c: c, "text utf-8": lambda c: F.encode(enc.assume_utf8(c), "utf-8"), "text iso-8859-1": lambda c: F.encode(F.decode(c, "iso-8859-1"), "utf-8"),
    }
    out = None
    for name, read in modes.items():
        row = _trained_on(spark, sf_dir, coded.withColumn("bytes", read(F.col("bytes"))), tests.withColumn("bytes", read(F.col("bytes")))).withColumn("mode", F.lit(name))
        out = row if out is None else out.unionByName(row)
    for store in ("parquet", "text"):
        folder = shared_folder(spark, f"store-{store}")
        models.save(pair_models(spark, sf_dir), folder, store)
        back = Scorer.collect(models.load(spark, folder, CFG, store))
        row = evaluate.precision(confusions(tests, back, ["mce"], ("robust",)), ["size"]).select("size", "cn", "cwn", "tests", F.lit(f"stored as {store}").alias("mode"))
        out = out.unionByName(row)
    return out


_LEAST = f"(SELECT min(n) FROM (SELECT sum({experiments._WORDS}) AS n FROM ({experiments.SPLIT_TRAIN}) GROUP BY lang))"


@query(
    "unequal_training",
    f"WITH {answers(experiments.variants({'raw': experiments.SPLIT_TRAIN, 'balanced': experiments.limited(_LEAST)}), tests_of(splits.SIZES), REPORTED)} SELECT variant AS training, preset, measure, size, {CN} AS cn, {CWN} AS cwn FROM confusion GROUP BY 1, 2, 3, 4",
)
def _(spark, sf_dir):
    """All training text against the same amount for each language, by measure: does inequality hurt the simple ones?"""
    train, _ = splits.split(texts(spark, sf_dir))
    least = train.groupBy("lang").agg(F.sum(F.size(words(F.col("text")))).alias("n")).agg(F.min("n")).first()[0]
    tests, out = cut(test_fragments(spark, sf_dir)), None
    for name, part in (("raw", train), ("balanced", _limited(train, least))):
        m = models.train(enc.encoded_docs(part).select("pair", "bytes"), CFG)
        row = evaluate.precision(confusions(tests, Scorer.collect(m), list(REPORTED)), ["preset", "measure", "size"]).select(F.lit(name).alias("training"), "preset", "measure", "size", "cn", "cwn")
        out = row if out is None else out.unionByName(row)
    return out


NOISE = (0, 5, 20, 40)


@query("noise", f"WITH {answers(experiments.variants({str(n): experiments.noisy(n) for n in NOISE}), tests_of(splits.SIZES), ['mce'], ('robust',))} " + _BY_VARIANT.format(cast="::INTEGER", name="noise"))
def _(spark, sf_dir):
    """Training lines of other languages mixed in: 0, 5, 20 and 40 percent."""
    train, _ = splits.split(texts(spark, sf_dir))
    lines = train.select("doc_id", "lang", F.posexplode(F.split("text", "\n")).alias("i", "text"))
    langs = ["de", "en", "es", "fr"]
    other = F.element_at(F.filter(F.array(*map(F.lit, langs)), lambda x: x != F.col("lang")), (F.pmod(F.col("doc_id") + F.col("i"), F.lit(3)) + 1).cast("int"))
    draw = F.pmod(F.col("doc_id") * 31 + F.col("i") * 17, F.lit(100))
    label = F.concat_ws("+", *[F.concat(F.lit(f"{p}|"), F.when(draw < p, other).otherwise(F.col("lang"))) for p in NOISE])  # a line is counted once for all
    limits = {str(v): lambda truth, model, v=f"{v}|": model.startswith(v) for v in NOISE}
    m = models.train_encoded(lines.select(label.alias("lang"), "text"), CFG)
    found = mce_confusions(spark, sf_dir, scorer=Scorer.collect(m), limits=limits)
    return evaluate.precision(found, ["variant", "size"]).select(F.col("variant").cast("int").alias("noise"), "size", "cn", "cwn", "tests")


@query("word_readings")
def _(spark, sf_dir):
    """Words read as UTF-8 against words read in the encoding that the byte score guesses."""
    train, _ = splits.split(texts(spark, sf_dir))
    tests = cut(test_fragments(spark, sf_dir, (100,)))
    out = None
    for reading in ("utf-8", "guessed"):
        m = models.train(enc.encoded_docs(train).select("pair", "bytes"), IdentifyConfig(word_reading=reading))
        found = confusions(tests, Scorer.collect(m), list(REPORTED), ("robust",))
        row = evaluate.precision(found, ["measure"]).select(F.lit(reading).alias("reading"), "measure", "cn", "cwn", "tests")
        out = row if out is None else out.unionByName(row)
    return out


@query("sink_partitioned_models", f"SELECT 'c' AS kind, pair, count(*) AS grams FROM ({BYTE_MODELS}) GROUP BY 2 UNION ALL SELECT 'w', pair, count(*) FROM ({WORD_MODELS}) GROUP BY 2")
def _(spark, sf_dir):
    """The model store, written by kind and pair and read back."""
    from ..session import shared_folder

    folder = shared_folder(spark, "models")
    models.save(language_models(spark, sf_dir), folder)
    return spark.read.parquet(folder).groupBy("kind", "pair").agg(F.count("*").alias("grams"))


# --- pages and other corpora


def page_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    lang, charset = enhance.declared(F.col("html"))
    rows = texts(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", r"^https?://[^/]+/([a-z]{2})/", 1).alias("url_lang"), lang.alias("declared_lang"), charset.alias("declared_charset"), enhance.visible_text(F.col("html")).alias("text"))
    return rows.withColumn("bytes", F.encode("text", "utf-8"))


@query("html_declared", "SELECT page_id, regexp_extract(url, '^https?://[^/]+/([a-z]{2})/', 1) AS url_lang, lower(regexp_extract(html, '<html[^>]*\\slang=\"([A-Za-z\\-]+)\"', 1)) AS declared_lang, lower(regexp_extract(html, '<meta[^>]*charset=\"?([A-Za-z0-9\\-]+)', 1)) AS declared_charset FROM pages")
def _(spark, sf_dir):
    return page_texts(spark, sf_dir).select("page_id", "url_lang", "declared_lang", "declared_charset")


_STRIP = "trim(regexp_replace(replace(replace(replace(replace(replace(replace(regexp_replace(regexp_replace(html, '(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g'), '&lt;', '<'), '&gt;', '>'), '&quot;', '\"'), '&#39;', ''''), '&nbsp;', ' '), '&amp;', '&'), '[ \\t\\r\\n]+', ' ', 'g'))"


@query("html_strip", f"SELECT page_id, {_STRIP} AS text FROM pages")
def _(spark, sf_dir):
    return page_texts(spark, sf_dir).select("page_id", "text")


def by_url(page: Column) -> Column:
    return F.regexp_extract(page, r"^https?://[^/]+/([a-z]{2})/", 1)


_PAGE = f"SELECT page_id, regexp_extract(url, '^https?://[^/]+/([a-z]{{2}})/', 1) AS lang, {_STRIP} AS text FROM pages"
_PAGE_TESTS = f"SELECT page_id AS test_id, lang || '::' || e AS pair, lang, page_id, e, 0::INTEGER AS size, hx FROM (SELECT page_id, lang, 'utf-8' AS e, hex(encode(text)) AS hx FROM ({_PAGE})) WHERE hx <> ''"
_PAGE_CHOSEN = f"WITH {answers(experiments.LANGUAGES, _PAGE_TESTS, ['mce'], ('robust',))}"


@query("page_language", f"{_PAGE_CHOSEN} SELECT lang AS url_lang, split_part(cwn, '::', 1) AS lang, count(*) AS pages, round(100.0 * count(*) / sum(count(*)) OVER (PARTITION BY t.lang), 4) AS percent FROM chosen c JOIN tests t ON t.test_id = c.test_id GROUP BY t.lang, 2")
def _(spark, sf_dir):
    """Language of the visible text of pages against that of the URL, and the share of each answer among the pages of a language."""
    found = kernel.identify(page_texts(spark, sf_dir), language_scorer(spark, sf_dir), ["page_id", "url_lang"]).where("status <> 'empty'")
    counts = found.groupBy("url_lang", "lang").agg(F.count("*").alias("pages"))
    return counts.withColumn("percent", F.round(100 * F.col("pages") / F.sum("pages").over(Window.partitionBy("url_lang")), 4))


#: How close two scores must be, as a share of the best one, for a declaration to decide; a fixed choice, not tuned.
CLOSE = 0.05
_WRONG = "CASE WHEN page_id % 5 = 0 THEN CASE WHEN d = 'en' THEN 'fr' ELSE 'en' END ELSE d END"
_DECLARED = f"SELECT page_id, {_WRONG} AS d FROM (SELECT page_id, lower(regexp_extract(html, '<html[^>]*\\slang=\"([A-Za-z\\-]+)\"', 1)) AS d FROM pages)"


@query(
    "page_declared",
    f"""{_PAGE_CHOSEN}, r AS (SELECT t.lang AS truth, split_part(cwn, '::', 1) AS scored, d, CASE WHEN two IS NOT NULL AND abs(one - two) <= {CLOSE} * abs(one) AND d <> '' THEN d ELSE split_part(cwn, '::', 1) END AS final
    FROM chosen c JOIN tests t ON t.test_id = c.test_id JOIN ({_DECLARED}) x ON x.page_id = t.page_id)
    SELECT round(100 * avg((scored = truth)::INTEGER), 4) AS scored, round(100 * avg((d = truth)::INTEGER), 4) AS declared, round(100 * avg((final = truth)::INTEGER), 4) AS combined, count(*) AS pages FROM r""",
)
def _(spark, sf_dir):
    """Every fifth declaration made wrong: precision of the score, of the declaration alone, of the declaration as a tie-break."""
    rows = page_texts(spark, sf_dir).withColumn("declared_lang", F.when(F.pmod("page_id", F.lit(5)) == 0, F.when(F.col("declared_lang") == "en", "fr").otherwise("en")).otherwise(F.col("declared_lang")))
    found = enhance.with_declared(kernel.identify(rows, language_scorer(spark, sf_dir), ["page_id", "url_lang", "declared_lang"]).where("status <> 'empty'"), close=CLOSE)
    right = lambda c: F.round(100 * F.avg((F.coalesce(F.col(c), F.lit("")) == F.col("url_lang")).cast("double")), 4)
    return found.agg(right("lang").alias("scored"), right("declared_lang").alias("declared"), right("final_lang").alias("combined"), F.count("*").alias("pages"))


@query("page_encoding_declared")
def _(spark, sf_dir):
    """Pages stored in each encoding of their language that declare it, every fifth wrongly: precision of language and encoding by the score,
    by the declaration, and with the declaration as evidence where it fits the bytes."""
    rows = page_texts(spark, sf_dir).select("page_id", F.col("url_lang").alias("lang"), "text", F.col("page_id").alias("doc_id"))
    coded = enc.encoded_docs(rows).select("doc_id", "pair", "lang", F.col("enc").alias("true_enc"), "bytes")
    other = F.when(F.col("true_enc") == "iso-8859-1", "font8").otherwise("iso-8859-1")
    coded = coded.withColumn("declared_charset", F.when(F.pmod("doc_id", F.lit(5)) == 0, other).otherwise(F.col("true_enc"))).withColumnRenamed("lang", "true_lang")
    found = enhance.with_charset(coded, pair_scorer(spark, sf_dir), ["doc_id", "pair", "declared_charset", "bytes"])
    right = lambda c: F.round(100 * F.avg(F.coalesce(c == F.col("pair"), F.lit(False)).cast("double")), 4)
    close = F.explode(F.array(*map(F.lit, (0.0, 0.002, 0.01, 0.05)))).alias("close")
    each = found.select("*", close).withColumn("final", F.when(F.col("gap") <= F.col("close"), F.col("bound_pair")).otherwise(F.col("best_pair")))
    declared = F.round(100 * F.avg((F.col("declared_charset") == F.split("pair", "::")[1]).cast("double")), 4)
    return each.groupBy("close", F.split("pair", "::")[1].alias("enc")).agg(right(F.col("best_pair")).alias("scored"), declared.alias("declared"), right(F.col("final")).alias("combined"), F.count("*").alias("pages"))


@query("page_spans")
def _(spark, sf_dir):
    return enhance.spans(page_texts(spark, sf_dir), language_scorer(spark, sf_dir))


@query("page_span_precision")
def _(spark, sf_dir):
    """Spans against the blocks of the page: a block of navigation, advertisement or footer is in another language than the article. By
    kind of block, the share of its bytes whose span is in the language that the block has, judged by the article's language."""
    pages = texts(spark, sf_dir, "pages").select("page_id", by_url(F.col("url")).alias("url_lang"), "html")
    blocks = enhance.blocks(pages, "html", ["page_id", "url_lang"])
    joined = blocks.groupBy("page_id", "url_lang").agg(F.array_sort(F.collect_list(F.struct("at", "kind", "text"))).alias("b"))
    body = joined.withColumn("text", F.array_join(F.transform("b", lambda x: x["text"]), " ")).withColumn("bytes", F.encode("text", "utf-8"))
    spans = enhance.spans(body.select("page_id", "bytes"), language_scorer(spark, sf_dir), window=60, step=20).withColumnRenamed("page_id", "span_id")
    length = F.expr("transform(b, x -> octet_length(encode(x.text, 'utf-8')) + 1)")
    placed = body.withColumn("n", length).select("page_id", "url_lang", F.posexplode("b").alias("i", "x"), "n")
    placed = placed.select("page_id", "url_lang", F.col("x.kind").alias("kind"), F.expr("aggregate(slice(n, 1, i), 0, (s, v) -> s + v)").alias("from"), F.expr("n[i] - 1").alias("size"))
    both = placed.join(spans, (F.col("page_id") == F.col("span_id")) & (F.col("start") < F.col("from") + F.col("size")) & (F.col("end") > F.col("from")))
    share = F.least(F.col("end"), F.col("from") + F.col("size")) - F.greatest(F.col("start"), F.col("from"))
    same = F.split("pair", "::")[0] == F.col("url_lang")
    return both.groupBy("kind").agg(F.sum(share).alias("n_bytes"), F.round(100 * F.sum(F.when(same, share).otherwise(0)) / F.sum(share), 4).alias("article_language"))


_UTF8_SQL = f"(SELECT doc_id, p.lang, p.enc, text FROM documents d JOIN ({_PAIRS_SQL}) p ON d.lang = p.lang)"


@query(
    "unicode_rule",
    f"""SELECT lang || '::' || enc AS pair, evidence, count(*) AS docs FROM (SELECT lang, enc, CASE WHEN enc = 'utf-16le' THEN CASE WHEN text = '' THEN 'ascii' ELSE 'utf-16le' END
    WHEN enc = 'roman7' OR NOT regexp_matches(text, '[^\\x00-\\x7f]') THEN 'ascii' WHEN enc = 'utf-8' THEN 'utf-8' ELSE 'none' END AS evidence FROM {_UTF8_SQL}) GROUP BY 1, 2""",
)
def _(spark, sf_dir):
    """What the Unicode rules say of all documents in all encodings."""
    coded = enc.encoded_docs(texts(spark, sf_dir))
    return coded.groupBy("pair", enc.unicode_evidence(F.col("bytes")).alias("evidence")).agg(F.count("*").alias("docs"))


@query("cascade")
def _(spark, sf_dir):
    """Scores, rules and declarations combined over test documents in all encodings: precision of the score and of the combination."""
    _, test = splits.split(texts(spark, sf_dir))
    coded = enc.encoded_docs(test).select("doc_id", "pair", "bytes", F.lit("").alias("declared_lang"))
    found = enhance.cascade(kernel.identify(coded, pair_scorer(spark, sf_dir), ["doc_id", "pair", "bytes", "declared_lang"]))
    right = lambda c: F.round(100 * F.avg(F.coalesce(c == F.col("pair"), F.lit(False)).cast("double")), 4)
    return found.agg(right(F.col("best_pair")).alias("scored"), right(F.concat_ws("::", "final_lang", "final_enc")).alias("combined"), F.count("*").alias("tests"))


def _categorised(spark: SparkSession, rows: DataFrame, group: str) -> DataFrame:
    """Train on four folds of (id, pair, bytes), test on the fifth: confusions of mce without words."""
    fold = F.pmod("id", F.lit(5))
    m = models.train(rows.where(fold != 0).select("pair", "bytes"), CFG, words=False)
    found = confusions(rows.where(fold == 0).select("pair", F.lit(0).alias("size"), "bytes"), Scorer.collect(m), ["mce"], ("robust",))
    return found.groupBy(F.lit(group).alias("task"), F.col("pair").alias("truth"), F.col("cn").alias("answer")).agg(F.sum("n").alias("n"))


def _categorised_sql(rows: str, group: str) -> str:
    """The same in SQL over (id, pair, text)."""
    coded = f"(SELECT id, pair, 'utf-8' AS e, hex(encode(text)) AS hx FROM ({rows}))"
    tests = f"SELECT row_number() OVER () AS test_id, pair, e, 0::INTEGER AS size, hx FROM {coded} WHERE id % 5 = 0"
    inner = answers(f"SELECT pair, e, hx FROM {coded} WHERE id % 5 <> 0", tests, ["mce"], ("robust",), words=False).replace(" JOIN tests t ON t.test_id = c.test_id GROUP BY ALL", " RIGHT JOIN tests t ON t.test_id = c.test_id GROUP BY ALL")
    return f"SELECT '{group}' AS task, pair AS truth, cn AS answer, sum(n)::BIGINT AS n FROM (WITH {inner} SELECT * FROM confusion) GROUP BY 1, 2, 3"


def _label_sql(c: str) -> str:
    return _categorised_sql(f"SELECT doc_id AS id, '{c}::' || {c} AS pair, text FROM documents JOIN labels USING (doc_id) WHERE {c} IS NOT NULL", c)


@query("categorize_labels", f"{_label_sql('quality')} UNION ALL {_label_sql('toxic')}")
def _(spark, sf_dir):
    """The same method with quality and toxicity as classes."""
    rows = texts(spark, sf_dir).join(table(spark, sf_dir, "labels").select("doc_id", "quality", "toxic"), "doc_id").select(F.col("doc_id").alias("id"), "quality", "toxic", F.encode("text", "utf-8").alias("bytes"))
    one = lambda c: _categorised(spark, rows.where(F.col(c).isNotNull()).select("id", F.concat(F.lit(f"{c}::"), F.col(c).cast("string")).alias("pair"), "bytes"), c)
    return one("quality").unionByName(one("toxic"))


@query("topic_source", f"{_categorised_sql('SELECT doc_id AS id, source AS pair, text FROM documents', 'source')} UNION ALL {_categorised_sql('SELECT conv_id AS id, role AS pair, text FROM conversations', 'role')}")
def _(spark, sf_dir):
    """Documents by source and turns by role."""
    docs = texts(spark, sf_dir).select(F.col("doc_id").alias("id"), F.col("source").alias("pair"), F.encode("text", "utf-8").alias("bytes"))
    turns = texts(spark, sf_dir, "conversations").select(F.col("conv_id").alias("id"), F.col("role").alias("pair"), F.encode("text", "utf-8").alias("bytes"))
    return _categorised(spark, docs, "source").unionByName(_categorised(spark, turns, "role"))


_LETTERS = "string_agg(upper(substr(event_type, 1, 1)), '' ORDER BY ts, event_id)"
_SEQUENCES = f"(SELECT user_id, CASE WHEN day(ts) <= 15 THEN 'first' ELSE 'second' END AS pair, {_LETTERS} AS text FROM events GROUP BY 1, 2)"
_EVENT_TESTS = oracles.models(oracles.counts(oracles.byte_grams(f"(SELECT user_id || '/' || pair AS test_id, text FROM {_SEQUENCES} WHERE user_id % 2 = 1)", "test_id"), "test_id"), "test_id", CFG.keep_c)
_EVENT_MODELS = oracles.models(oracles.counts(oracles.byte_grams(f"(SELECT pair, text FROM {_SEQUENCES} WHERE user_id % 2 = 0)", "pair"), "pair"), "pair", CFG.keep_c)


@query(
    "event_sequence",
    f"WITH {oracles.accumulated(_EVENT_TESTS, _EVENT_MODELS)}, best AS (SELECT test_id, pair FROM (SELECT *, row_number() OVER (PARTITION BY test_id ORDER BY {oracles.best_first(oracles.formula('mce', 'robust', CFG.keep_c), 'mce', 'robust')}) AS pos FROM z) WHERE pos = 1) SELECT split_part(test_id, '/', 2) AS truth, pair AS answer, count(*) AS n FROM best GROUP BY 1, 2",
)
def _(spark, sf_dir):
    """Sequences of event types by user and half of the month; models from even users, tests from odd ones."""
    e = table(spark, sf_dir, "events")
    half = F.when(F.dayofmonth("ts") <= 15, "first").otherwise("second")
    letters = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_id", F.upper(F.substring("event_type", 1, 1)).alias("c")))), lambda x: x["c"]), "")
    seq = e.groupBy("user_id", half.alias("pair")).agg(letters.alias("text")).withColumn("bytes", F.encode("text", "utf-8"))
    seq = cut(seq.select("user_id", "pair", "bytes"))
    m = models.train(seq.where("user_id % 2 = 0").select("pair", "bytes"), CFG, words=False)
    found = kernel.identify(seq.where("user_id % 2 = 1").withColumnRenamed("pair", "truth"), m, ["user_id", "truth"], cfg=IdentifyConfig(a=0.0))
    return found.groupBy("truth", F.col("best_pair").alias("answer")).agg(F.count("*").alias("n"))


@query("conversation_language", f"""WITH {answers(experiments.LANGUAGES, experiments.numbered("SELECT conv_id::VARCHAR AS pair, 'utf-8' AS e, 0::INTEGER AS size, hex(encode(text)) AS hx FROM conversations"), ['mce'], ('robust',))}, n AS (SELECT pair::BIGINT AS conv_id, split_part(cwn, '::', 1) AS lang, sum(n) AS n FROM confusion GROUP BY 1, 2) SELECT conv_id, arg_max(lang, struct_pack(n := n, lang := lang)) AS lang, round(max(n) / sum(n), 6) AS agreement, sum(n)::BIGINT AS turns FROM n GROUP BY 1""")
def _(spark, sf_dir):
    """Language of each turn, and how far the turns of a conversation agree."""
    turns = texts(spark, sf_dir, "conversations").select("conv_id", "turn", F.encode("text", "utf-8").alias("bytes"))
    found = kernel.identify(turns, language_scorer(spark, sf_dir), ["conv_id", "turn"]).where("status <> 'empty'")
    counts = found.groupBy("conv_id", "lang").agg(F.count("*").alias("n"))
    return counts.groupBy("conv_id").agg(F.max_by("lang", F.struct("n", "lang")).alias("lang"), F.round(F.max("n") / F.sum("n"), 6).alias("agreement"), F.sum("n").alias("turns"))


_BENCH = "(SELECT item_id AS doc_id, 'en' AS lang, text FROM benchmark)"


@query("cross_corpus", f"WITH {answers(experiments.TRAIN, experiments.fragments(f'({experiments.encoded(_BENCH)})', (50, 0)), REPORTED)} SELECT pair, preset, measure, size, {CN} AS cn, {CWN} AS cwn, {HIT} AS hit, {N} AS tests FROM confusion GROUP BY 1, 2, 3, 4")
def _(spark, sf_dir):
    """Trained on documents, tested on the benchmark, which is English, in all encodings of English; pieces of 50 bytes and whole items."""
    items = texts(spark, sf_dir, "benchmark").select(F.col("item_id").alias("doc_id"), F.lit("en").alias("lang"), "text")
    found = confusions(splits.fragments(enc.encoded_docs(items), (50, 0)), pair_scorer(spark, sf_dir), list(REPORTED))
    return evaluate.precision(found, ["pair", "preset", "measure", "size"])


_PAIRED = oracles.accumulated(f"SELECT pair AS test_id, n, gram, cnt, prob, logp, rank FROM ({BYTE_MODELS})", BYTE_MODELS)


@query("model_similarity", f"WITH {_PAIRED} SELECT test_id AS one, pair AS other, {oracles.all_formulas('robust', CFG.keep_c)} FROM z")
def _(spark, sf_dir):
    """The models against each other under every measure."""
    m = language_models(spark, sf_dir).byte
    t = m.withColumnRenamed("pair", "test_id")
    sums = score_all(t, totals(t, ["test_id"]), m, totals(m, ["pair"]))
    return scores(sums, list(MEASURES), "robust", CFG).select(F.col("test_id").alias("one"), F.col("pair").alias("other"), *[r6(F.col(n)).alias(n) for n in MEASURES])


def _ranked_sql(name: str) -> str:
    return f"SELECT test_id, '{name}' AS measure, pair FROM (SELECT *, row_number() OVER (PARTITION BY test_id ORDER BY {oracles.best_first(oracles.formula(name, 'robust', CFG.keep_c), name, 'robust')}) AS pos FROM z) WHERE pos = 1"


@query("measure_agreement", f"{SCORED}, best AS ({' UNION ALL '.join(_ranked_sql(n) for n in MEASURES)}) SELECT a.measure AS one, b.measure AS other, round(avg((a.pair = b.pair)::INTEGER::DOUBLE), 6) AS agreement FROM best a JOIN best b ON a.test_id = b.test_id AND a.measure < b.measure GROUP BY 1, 2")
def _(spark, sf_dir):
    """On what share of the benchmark two measures choose the same pair."""
    wide = scores(byte_sums(spark, sf_dir), list(MEASURES), "robust", CFG)
    long = wide.select("test_id", "pair", F.explode(F.array(*[F.struct(F.lit(n).alias("measure"), identify.directed(F.col(n), n, "robust").alias("d")) for n in MEASURES])).alias("x")).select("test_id", "pair", "x.*")
    best = long.groupBy("test_id", "measure").agg(F.min_by("pair", F.struct("d", "pair")).alias("best"))
    a, b = best.alias("a"), best.alias("b")
    both = a.join(b, (F.col("a.test_id") == F.col("b.test_id")) & (F.col("a.measure") < F.col("b.measure")))
    return both.groupBy(F.col("a.measure").alias("one"), F.col("b.measure").alias("other")).agg(r6(F.avg((F.col("a.best") == F.col("b.best")).cast("double"))).alias("agreement"))



_DIRECTED = " UNION ALL ".join(f"SELECT test_id, pair, '{n}' AS measure, rank() OVER (PARTITION BY test_id ORDER BY {oracles.best_first(oracles.formula(n, 'robust', CFG.keep_c), n, 'robust').removesuffix(', pair')})::DOUBLE AS r FROM z" for n in MEASURES if n != "dl")


@query("measure_spearman", f"{SCORED}, d AS ({_DIRECTED}) SELECT a.measure AS one, b.measure AS other, round(corr(a.r, b.r), 6) + 0.0 AS rho FROM d a JOIN d b ON a.test_id = b.test_id AND a.pair = b.pair AND a.measure < b.measure GROUP BY 1, 2")
def _(spark, sf_dir):
    """Rank correlation of the measures over the benchmark and the models, ranks within each text; the constant one is left out."""
    wide = scores(byte_sums(spark, sf_dir), list(MEASURES), "robust", CFG)
    long = wide.select("test_id", "pair", F.explode(F.array(*[F.struct(F.lit(n).alias("measure"), identify.directed(F.col(n), n, "robust").alias("d")) for n in MEASURES if n != "dl"])).alias("x")).select("test_id", "pair", "x.*")
    ranked = long.withColumn("r", F.rank().over(Window.partitionBy("test_id", "measure").orderBy("d")).cast("double"))
    a, b = ranked.alias("a"), ranked.alias("b")
    both = a.join(b, (F.col("a.test_id") == F.col("b.test_id")) & (F.col("a.pair") == F.col("b.pair")) & (F.col("a.measure") < F.col("b.measure")))
    return both.groupBy(F.col("a.measure").alias("one"), F.col("b.measure").alias("other")).agg(r6(F.corr("a.r", "b.r")).alias("rho"))
