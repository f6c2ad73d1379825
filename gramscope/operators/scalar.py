"""Strings, dates, mathematics, nested types, JSON, vectors, event windows, streams and SQL functions on the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import sql as functions
from ..functions.kernel import identify
from ..plans import experiments, oracles, workloads
from ..sources import encodings as enc
from ..sources.readers import stream, table, texts
from ..streaming import streams

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


@query("str_scalars", "SELECT doc_id, octet_length(encode(text))::INTEGER AS bytes, substr(text, 1, 5) AS head, translate(lang, 'defrs', 'DEFRS') AS l, regexp_replace(source, '[0-9]+', '#', 'g') AS s, lpad(doc_id::VARCHAR, 8, '0') AS padded, hex(encode(substr(text, 1, 3))) AS h, upper(trim(lang)) AS u, levenshtein(lang, source)::INTEGER AS d, concat_ws('-', lang, source) AS ls FROM documents")
def _(spark, sf):
    c = F.col
    return table(spark, sf, "documents").select(
        "doc_id", F.octet_length("text").alias("bytes"), F.substring("text", 1, 5).alias("head"), F.translate("lang", "defrs", "DEFRS").alias("l"), F.regexp_replace("source", "[0-9]+", "#").alias("s"),
        F.lpad(c("doc_id").cast("string"), 8, "0").alias("padded"), F.hex(F.encode(F.substring("text", 1, 3), "utf-8")).alias("h"), F.upper(F.trim("lang")).alias("u"), F.levenshtein("lang", "source").alias("d"), F.concat_ws("-", "lang", "source").alias("ls"),
    )


_SINGLE = f"(SELECT p.lang, p.enc, text FROM documents d JOIN ({workloads._PAIRS_SQL}) p ON d.lang = p.lang WHERE p.enc IN ('iso-8859-1', 'roman7'))"


@query("str_valid_utf8", f"SELECT lang || '::' || enc AS pair, round(avg((enc = 'roman7' OR NOT regexp_matches(text, '[^\\x00-\\x7f]'))::INTEGER::DOUBLE), 6) AS valid FROM {_SINGLE} GROUP BY lang, enc")
def _(spark, sf):
    """Share of texts whose bytes are well-formed UTF-8, in Latin-1 and in the ASCII romanisation."""
    coded = enc.encoded_docs(texts(spark, sf), ["iso-8859-1", "roman7"])
    return coded.groupBy("pair").agg(workloads.r6(F.avg(F.is_valid_utf8(F.col("bytes").cast("string")).cast("double"))).alias("valid"))


@query("url_parts", "SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '://([^/?#]+)', 1) AS host, regexp_extract(url, '://[^/?#]+([^?#]*)', 1) AS path FROM pages")
def _(spark, sf):
    return table(spark, sf, "pages").select("page_id", F.parse_url("url", F.lit("PROTOCOL")).alias("scheme"), F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PATH")).alias("path"))


@query("regex_extract_all", "SELECT page_id, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))::INTEGER AS links FROM pages")
def _(spark, sf):
    return table(spark, sf, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("links"))


@query("date_scalars", "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS m, year(o_orderdate)::INTEGER AS y, quarter(o_orderdate)::INTEGER AS q, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INTEGER AS d, (o_orderdate::DATE + INTERVAL 2 MONTH)::DATE::VARCHAR AS later FROM orders")
def _(spark, sf):
    d = F.col("o_orderdate")
    return table(spark, sf, "orders").select("o_orderkey", F.date_trunc("month", d).cast("timestamp_ntz").alias("m"), F.year(d).alias("y"), F.quarter(d).alias("q"), F.datediff(d, F.lit("1992-01-01")).alias("d"), F.add_months(d.cast("date"), 2).cast("string").alias("later"))


@query("math_scalars", "SELECT l_orderkey, l_linenumber, round(ln(l_extendedprice), 6) AS l, round(pow(l_discount, 2), 6) AS p, round(l_extendedprice / nullif(l_discount, 0), 4) AS q, greatest(l_tax, l_discount) AS g, abs(l_discount - l_tax) AS a, round(exp(l_tax), 6) AS e FROM lineitem")
def _(spark, sf):
    c = F.col
    return table(spark, sf, "lineitem").select(
        "l_orderkey", "l_linenumber", F.round(F.log("l_extendedprice"), 6).alias("l"), F.round(F.pow("l_discount", F.lit(2)), 6).alias("p"), F.round(F.try_divide("l_extendedprice", "l_discount"), 4).alias("q"),
        F.greatest("l_tax", "l_discount").alias("g"), F.abs(c("l_discount") - c("l_tax")).alias("a"), F.round(F.exp("l_tax"), 6).alias("e"),
    )


@query("array_scalars", "SELECT vec_id, len(embedding)::INTEGER AS n, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS norm2, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS positive, round(embedding[1]::DOUBLE, 5) AS first FROM embeddings")
def _(spark, sf):
    e = F.col("embedding")
    return table(spark, sf, "embeddings").select(
        "vec_id", F.size(e).alias("n"), F.round(F.aggregate(e, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 4).alias("norm2"),
        F.size(F.filter(e, lambda x: x > 0)).alias("positive"), F.round(F.element_at(e, 1).cast("double"), 5).alias("first"),
    )


@query("map_scalars", "SELECT lang, n AS top FROM (SELECT lang, max(n) AS n FROM (SELECT lang, source, count(*) AS n FROM documents GROUP BY 1, 2) GROUP BY 1)")
def _(spark, sf):
    counts = table(spark, sf, "documents").groupBy("lang", "source").agg(F.count("*").alias("n"))
    m = counts.groupBy("lang").agg(F.map_from_entries(F.collect_list(F.struct("source", "n"))).alias("m"))
    return m.select("lang", F.array_max(F.map_values(F.map_filter("m", lambda k, v: v > 0))).alias("top"))


@query("score_map", f"{workloads.SCORED} SELECT test_id, pair, round({oracles.formula('mce', 'shared', 1000)}, 6) + 0.0 AS score FROM z")
def _(spark, sf):
    """Mutual cross entropy over shared grams as higher-order functions on compact models, one map for each model."""
    compact = lambda df, key: df.groupBy(key).agg(F.map_from_entries(F.collect_list(F.struct("gram", F.struct("prob", "logp")))).alias("m"))
    tests = compact(workloads.identify.test_models(workloads.benchmark_tests(spark, sf), workloads.CFG), "test_id").withColumnRenamed("m", "p")
    q = compact(workloads.language_models(spark, sf).byte, "pair").withColumnRenamed("m", "q")
    term = lambda s, e: s + F.when(F.element_at("q", e["key"]).isNotNull(), e["value"]["prob"] * F.element_at("q", e["key"])["logp"] + F.element_at("q", e["key"])["prob"] * e["value"]["logp"]).otherwise(0.0)
    return tests.crossJoin(F.broadcast(q)).select("test_id", "pair", workloads.r6(F.aggregate(F.map_entries("p"), F.lit(0.0), term)).alias("score"))


@query("json_props", "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")
def _(spark, sf):
    return table(spark, sf, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@query("json_roundtrip", "SELECT doc_id, lang FROM documents")
def _(spark, sf):
    packed = table(spark, sf, "documents").select(F.to_json(F.struct("doc_id", "lang")).alias("j"))
    return packed.select(F.from_json("j", "doc_id long, lang string").alias("x")).select("x.*")


@query("vector_cosine", """WITH e AS (SELECT vec_id, label, embedding, sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))) AS n FROM embeddings),
p AS (SELECT a.vec_id AS one, b.vec_id AS other, round(list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda x: x[1]::DOUBLE * x[2]::DOUBLE)) / (a.n * b.n), 5) AS c FROM e a JOIN e b ON a.label = b.label AND a.vec_id <> b.vec_id)
SELECT one, c AS best FROM (SELECT *, row_number() OVER (PARTITION BY one ORDER BY c DESC) AS k FROM p) WHERE k = 1""")
def _(spark, sf):
    """Cosine to the nearest vector of the same label."""
    e = table(spark, sf, "embeddings").select("vec_id", "label", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    e = e.withColumn("n", F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x)))
    a, b = e.select(F.col("vec_id").alias("one"), "label", F.col("v").alias("va"), F.col("n").alias("na")), e.select(F.col("vec_id").alias("other"), "label", F.col("v").alias("vb"), F.col("n").alias("nb"))
    dot = F.aggregate(F.zip_with("va", "vb", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    both = a.join(b, "label").where("one <> other").select("one", F.round(dot / (F.col("na") * F.col("nb")), 5).alias("c"))
    return both.groupBy("one").agg(F.max("c").alias("best"))


# --- windows over events, in batch and as streams

_TUMBLING = "SELECT time_bucket(INTERVAL 1 HOUR, ts, TIMESTAMP '2000-01-01') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2"
_SLIDING = "SELECT time_bucket(INTERVAL 30 MINUTE, ts, TIMESTAMP '2000-01-01') - s * INTERVAL 30 MINUTE AS start, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS s) GROUP BY 1, 2"


@query("tumbling_events", _TUMBLING)
def _(spark, sf):
    return table(spark, sf, "events").groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("sliding_events", _SLIDING)
def _(spark, sf):
    return table(spark, sf, "events").groupBy(F.window("ts", "1 hour", "30 minutes").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("session_events", "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")
def _(spark, sf):
    return table(spark, sf, "events").groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def _event_stream(spark: SparkSession, sf: str, files: int = 4) -> DataFrame:
    """The events as a stream of files in order of time.

    The source takes files by their modification time, so they are written one after the other, in order; files that
    tasks write side by side would come in any order, and the watermark would take the earlier ones for late.
    """
    e = table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    folder = streams.shared_folder(spark, "events")
    edges = e.select(F.percentile_approx(F.unix_micros("ts"), [i / files for i in range(1, files)], 10_000)).first()[0] or []
    low = None
    for high in [*edges, None]:
        part = e if low is None else e.where(F.unix_micros("ts") > low)
        part = part if high is None else part.where(F.unix_micros("ts") <= high)
        streams.append_file(part.sortWithinPartitions("ts"), folder)
        low = high
    return stream(spark, folder, e.schema)


@query("stream_tumbling", _TUMBLING)
def _(spark, sf):
    """Windowed counts of a stream in complete mode: the last state equals the batch."""
    e = _event_stream(spark, sf)
    counts = e.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")
    return _last(counts, "complete")


def _last(counts: DataFrame, mode: str) -> DataFrame:
    """What the last epoch of a stream has written."""
    spark = counts.sparkSession
    folder, seen = streams.shared_folder(spark, "last"), []

    def keep(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/{epoch:06d}")
        seen.append(epoch)

    counts.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{folder}-state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(counts.schema).parquet(f"{folder}/{max(seen):06d}")


#: Windows that end at or before the watermark, which is ten minutes behind the last event.
_CLOSED = f"SELECT * FROM ({_TUMBLING}) WHERE start + INTERVAL 1 HOUR <= (SELECT date_trunc('milliseconds', max(ts)) - INTERVAL 10 MINUTE FROM events)"


@query("stream_tumbling_watermark", _CLOSED)
def _(spark, sf):
    """Appended windows: those the watermark has closed, with all their events."""
    closed = streams.run(streams.windowed(_event_stream(spark, sf), "1 hour"))
    return closed.withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("stream_dedup", "SELECT count(DISTINCT event_id) AS events FROM events")
def _(spark, sf):
    once = streams.run(streams.deduplicated(_event_stream(spark, sf), ["event_id"]).select("event_id"))
    return once.agg(F.count("*").alias("events"))


@query("stream_user_state", "SELECT user_id, count(*) AS events, count(*) FILTER (WHERE event_type = 'purchase') AS purchases FROM events GROUP BY 1")
def _(spark, sf):
    """Counts kept in state by user; the largest of each user's updates is its last."""
    updates = streams.run(streams.user_counts(_event_stream(spark, sf).select("user_id", "event_type")), "update")
    return updates.groupBy("user_id").agg(F.max("events").alias("events"), F.max("purchases").alias("purchases"))


@query("stream_identify", workloads.ORACLES["identify_cwn"])
def _(spark, sf):
    """The benchmark as a stream against broadcast models: the same as in batch."""
    folder = streams.split_files(spark, workloads.benchmark_tests(spark, sf), 3)
    found = streams.identify_stream(stream(spark, folder, "test_id string, bytes binary"), workloads.language_scorer(spark, sf), ["test_id"])
    return streams.run(found).select("test_id", "best_pair", F.round("score", 6).alias("score"))


@query("stream_static_join", "SELECT lang, count(*) AS n FROM documents JOIN labels USING (doc_id) GROUP BY 1")
def _(spark, sf):
    folder = streams.split_files(spark, table(spark, sf, "documents").select("doc_id", "lang"), 3)
    s = stream(spark, folder, "doc_id long, lang string").join(table(spark, sf, "labels"), "doc_id").select("lang")
    return streams.run(s).groupBy("lang").agg(F.count("*").alias("n"))


@query("stream_train_counts", workloads.BYTE_COUNTS)
def _(spark, sf):
    """Training counts merged batch by batch equal those of the whole."""
    folder = streams.split_files(spark, workloads.by_language(table(spark, sf, "documents")).select("pair", "bytes"), 3)
    return streams.training_counts(stream(spark, folder, "pair string, bytes binary"))()


# --- SQL functions


@query("udf_identify", workloads._combined_sql(f"SELECT test_id, best_pair FROM ({workloads._DECIDE})"))
def _(spark, sf):
    functions.register(spark, workloads.language_scorer(spark, sf))
    workloads.benchmark_tests(spark, sf).createOrReplaceTempView("__tests")
    return spark.sql("SELECT test_id, identify(bytes) AS best_pair FROM __tests")


@query("udaf_model", f"SELECT role, count(*)::INTEGER AS grams, sum(cnt)::BIGINT AS total FROM ({oracles.models(oracles.counts(oracles.byte_grams('(SELECT role, text FROM conversations)', 'role'), 'role'), 'role', 1000)}) GROUP BY 1")
def _(spark, sf):
    rows = texts(spark, sf, "conversations").select("role", F.encode("text", "utf-8").alias("bytes"))
    m = rows.groupBy("role").agg(functions.gram_model_udf(4, 1000)("bytes").alias("m"))
    return m.select("role", F.size("m").alias("grams"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda s, x: s + x).alias("total"))


@query("udtf_byte_grams", f"SELECT n, gram, count(*) AS cnt FROM ({oracles.byte_grams('(SELECT item_id, text FROM benchmark)', 'item_id')}) WHERE gram IS NOT NULL GROUP BY 1, 2")
def _(spark, sf):
    return functions.lateral_grams(spark, texts(spark, sf, "benchmark").select("text"), 4)


_ALL_DOCUMENTS = "SELECT doc_id AS test_id, lang || '::utf-8' AS pair, 'utf-8' AS e, 0::INTEGER AS size, hex(encode(text)) AS hx FROM documents WHERE text <> ''"


@query(
    "identify_all_documents",
    f"""WITH {experiments.answers(experiments.TRAIN, _ALL_DOCUMENTS, ['mce'], ('robust',))} SELECT doc_id, lang AS true_lang, cwn AS best_pair, split_part(cwn, '::', 1) AS lang, split_part(cwn, '::', 2) AS enc, round(one, 6) AS score, round(abs(one - two), 6) AS margin,
    CASE WHEN cwn IS NULL THEN 'empty' WHEN round(abs(one - two), 6) = 0 THEN 'tie' ELSE 'ok' END AS status FROM documents LEFT JOIN chosen ON test_id = doc_id""",
)
def _(spark, sf):
    """All documents against all language-encoding pairs in one narrow pass."""
    rows = texts(spark, sf).select("doc_id", F.col("lang").alias("true_lang"), F.encode("text", "utf-8").alias("bytes"))
    found = identify(rows, workloads.pair_scorer(spark, sf), ["doc_id", "true_lang"])
    return found.withColumn("score", F.round("score", 6)).withColumn("margin", F.round("margin", 6))
