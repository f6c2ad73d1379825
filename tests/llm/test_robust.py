"""Every operator and pipeline stage on nulls, empty and long texts, ties, repeated rows, empty tables and clashing columns."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from gramscope.llm import bpe, decontam, licenses, quality, repetition, secrets, sharding, simhash, substrings, tokencount

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "word " * 30000 + "".join(chr(97 + i % 26) for i in range(50000))
ROWS = [
    (1, "the quick brown fox jumps over the lazy dog again and again until night", "en", "s", 70), (1, "the quick brown fox jumps over the lazy dog again and again until night", "en", "s", 70),
    (2, "the quick brown fox jumps over the lazy dog again and again until night", "en", "s", 70), (3, None, None, None, None), (4, "", "en", "s", 0), (None, "some text of no document", "en", "s", 24),
    (None, None, None, None, None), (5, "   \n\t ", "en", "s", 6), (6, LONG, "en", "s", len(LONG)), (7, "!!! ... ***", "en", None, 11), (8, "漢字 and émile \x00 zero", "fr", "s", 21),
]
CLASHING = ["tokens", "n_tokens", "keep", "group_id", "g", "h", "at", "host", "path", "q", "t", "quality", "toxicity", "key", "region", "__drop", "count", "w", "v", "item_id", "start"]


def benchmark(spark, rows=((1, "over the lazy dog again and again until night"), (2, None), (3, ""))):
    return spark.createDataFrame(list(rows), "item_id long, text string")


def labels(spark, rows=((1, 1, 0), (4, 0, 0), (8, 1, 1), (None, 1, 1), (3, None, None))):
    return spark.createDataFrame(list(rows), "doc_id long, quality int, toxic int")


OPERATORS = {
    "decontam": lambda s, d: decontam.contaminated(d, benchmark(s)),
    "substrings": lambda s, d: substrings.repeated_spans(d, 10, 5),
    "secrets": lambda s, d: secrets.secrets(d),
    "tokencount": lambda s, d: tokencount.token_counts(d),
    "simhash": lambda s, d: simhash.near_duplicates(d),
    "bpe": lambda s, d: bpe.encode(d),
    "quality": lambda s, d: quality.classify(d, labels(s), F.col("source"), F.col("lang")),
    "licenses": lambda s, d: licenses.licenses(d),
    "repetition": lambda s, d: repetition.repetition(d),
    "sharding": lambda s, d: sharding.assign(d),
}


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, SCHEMA)


@pytest.mark.parametrize("name", OPERATORS)
def test_hard_rows_and_clashing_columns(spark, docs, name):
    plain = OPERATORS[name](spark, docs)
    more = docs.select("*", *[F.lit("x").alias(c) for c in CLASHING])
    assert sorted(map(str, plain.collect())) == sorted(map(str, OPERATORS[name](spark, more).collect()))
    if name in ("tokencount", "bpe", "quality", "licenses", "repetition", "sharding"):
        assert plain.count() == len(ROWS)


@pytest.mark.parametrize("name", OPERATORS)
def test_empty_table(spark, name):
    assert OPERATORS[name](spark, spark.createDataFrame([], SCHEMA)).count() == 0


def test_defined_results(spark, docs):
    near = {(r.doc_id, r.group_id, r.keep) for r in simhash.near_duplicates(docs).collect()}
    assert near == {(1, 1, True), (2, 1, False)}
    hit = {(r.doc_id, r.item_id) for r in decontam.contaminated(docs, benchmark(spark)).collect()}
    assert hit == {(1, 1), (2, 1)}
    spans = {(r.doc_id, r.n_tokens, r.occurrences) for r in substrings.repeated_spans(docs, 10, 5).where("doc_id < 6").collect()}
    assert spans == {(1, 14, 3), (2, 14, 3)}
    tokens = {r.doc_id: (r.n_tokens, r.roundtrip) for r in bpe.encode(docs).where("doc_id IS NOT NULL").collect()}
    assert tokens[3] == (None, None) and tokens[4] == (0, True) and tokens[6][1] and tokens[8][1]
    counts = {r.doc_id: r.n_tokens for r in tokencount.token_counts(docs).where("doc_id IS NOT NULL").collect()}
    assert counts == {k: v[0] for k, v in tokens.items()}


def test_empty_benchmark_and_labels(spark, docs):
    assert decontam.contaminated(docs, benchmark(spark, ())).count() == 0
    assert decontam.without_contaminated(docs, benchmark(spark, ())).count() == len(ROWS)
    assert quality.classify(docs, labels(spark, ()), F.col("source"), F.col("lang")).where("keep").count() == len(ROWS)


def test_stages(spark, docs, tmp_path):
    benchmark(spark).write.parquet(f"{tmp_path}/benchmark.parquet")
    for extra in ([], CLASHING[2:]):
        df = docs.select("*", *[F.lit("x").alias(c) for c in extra])
        for i, (name, stage) in enumerate(corpus_pipeline.STAGES):
            out = stage(spark, df, str(tmp_path))
            last = i == len(corpus_pipeline.STAGES) - 1
            assert out.columns[: len(df.columns)] == df.columns and (last or out.columns == df.columns), name
            out.write.parquet(f"{tmp_path}/{len(extra)}-{name}")
            df = spark.read.parquet(f"{tmp_path}/{len(extra)}-{name}")
        kept = [r.doc_id for r in df.collect()]
        assert sorted(x for x in kept if x) == [3, 4, 5, 7, 8] and kept.count(None) == 2, kept


def test_stages_on_empty(spark, tmp_path):
    benchmark(spark).write.parquet(f"{tmp_path}/benchmark.parquet")
    df = spark.createDataFrame([], SCHEMA)
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, df, str(tmp_path))
        assert out.count() == 0, name
        df = spark.createDataFrame([], out.schema)
