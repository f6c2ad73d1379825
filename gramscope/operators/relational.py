"""Sources and sinks, filters, joins, aggregates, windows, sorts and set operations on the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.grams import byte_gram_counts
from ..session import shared_folder
from ..sources.readers import binary_files, table, text_files, texts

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


# --- sources and sinks


@query("scan_parquet_pruned", "SELECT doc_id, lang, n_chars FROM documents WHERE lang = 'fr' AND n_chars > 500")
def _(spark, sf):
    return table(spark, sf, "documents").where("lang = 'fr' AND n_chars > 500").select("doc_id", "lang", "n_chars")


@query("scan_csv_roundtrip", "SELECT * FROM nation")
def _(spark, sf):
    df, folder = table(spark, sf, "nation"), shared_folder(spark, "csv")
    df.write.csv(folder, header=True)
    return spark.read.schema(df.schema).csv(folder, header=True)


@query("scan_json_roundtrip", "SELECT * FROM labels")
def _(spark, sf):
    df, folder = table(spark, sf, "labels"), shared_folder(spark, "json")
    df.write.json(folder)
    return spark.read.schema(df.schema).json(folder)


@query("scan_text_lines", "SELECT region, count(*) AS n FROM (SELECT r_name AS region FROM region) GROUP BY 1")
def _(spark, sf):
    folder = shared_folder(spark, "lines")
    table(spark, sf, "region").select(F.col("r_name").alias("value")).write.text(folder)
    return spark.read.text(folder).groupBy(F.col("value").alias("region")).agg(F.count("*").alias("n"))


@query("scan_binary_files", "SELECT count(*) AS files, sum(octet_length(encode(text)))::BIGINT AS n_bytes FROM benchmark")
def _(spark, sf):
    """Every benchmark text as a file of its own, read as bytes."""
    return _one_file_each(spark, sf, lambda path: binary_files(spark, path).select(F.octet_length("bytes").alias("n")))


@query("scan_whole_text_files", "SELECT count(*) AS files, sum(length(text))::BIGINT AS n_bytes FROM benchmark")
def _(spark, sf):
    return _one_file_each(spark, sf, lambda path: text_files(spark, path).select(F.length("text").alias("n")))


def _one_file_each(spark: SparkSession, sf: str, read) -> DataFrame:
    folder = shared_folder(spark, "files")
    table(spark, sf, "benchmark").select("item_id", "text").write.partitionBy("item_id").option("lineSep", "\u0001").text(folder)
    # the writer ends each row with the separator, which the sizes leave out
    return read(f"{folder}/item_id=*/*.txt").agg(F.count("*").alias("files"), F.sum(F.col("n") - 1).alias("n_bytes"))


@query("sink_partitioned", "SELECT lang, count(*) AS docs, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY 1")
def _(spark, sf):
    """Partitioned by language, one partition overwritten again, read back."""
    folder, df = shared_folder(spark, "parts"), table(spark, sf, "documents").select("doc_id", "lang", "n_chars")
    df.write.partitionBy("lang").parquet(folder)
    df.where("lang = 'de'").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("lang").parquet(folder)
    return spark.read.parquet(folder).groupBy("lang").agg(F.count("*").alias("docs"), F.sum("n_chars").alias("chars"))


# --- filters and projections


@query("filter_predicates", "SELECT doc_id FROM documents WHERE lang IN ('de', 'es') AND source LIKE 'src1%' AND regexp_matches(text, '[0-9]') AND n_chars BETWEEN 100 AND 5000 AND lang IS NOT DISTINCT FROM 'de'")
def _(spark, sf):
    c = F.col
    return table(spark, sf, "documents").where(c("lang").isin("de", "es") & c("source").like("src1%") & c("text").rlike("[0-9]") & c("n_chars").between(100, 5000) & c("lang").eqNullSafe("de")).select("doc_id")


@query("project_case_bands", "SELECT doc_id, CASE WHEN n_chars < 200 THEN 'short' WHEN n_chars < 2000 THEN 'medium' ELSE 'long' END AS band FROM documents")
def _(spark, sf):
    return table(spark, sf, "documents").select("doc_id", F.when(F.col("n_chars") < 200, "short").when(F.col("n_chars") < 2000, "medium").otherwise("long").alias("band"))


@query("split_hash", "SELECT doc_id, (doc_id % 5)::BIGINT AS fold FROM documents")
def _(spark, sf):
    return table(spark, sf, "documents").select("doc_id", F.pmod("doc_id", F.lit(5)).cast("long").alias("fold"))


@query("sample_stratified", "SELECT doc_id, lang FROM (SELECT doc_id, lang, row_number() OVER (PARTITION BY lang ORDER BY md5(doc_id::VARCHAR), doc_id) AS k FROM documents) WHERE k <= 10")
def _(spark, sf):
    """Ten documents of each language, by hash."""
    w = Window.partitionBy("lang").orderBy(F.md5(F.col("doc_id").cast("string")), "doc_id")
    return table(spark, sf, "documents").select("doc_id", "lang", F.row_number().over(w).alias("k")).where("k <= 10").select("doc_id", "lang")


# --- joins


@query("join_broadcast_labels", "SELECT lang, sum(quality)::BIGINT AS good, count(*) AS n FROM documents JOIN labels USING (doc_id) GROUP BY 1")
def _(spark, sf):
    """The labels are broadcast where their size allows; a hint would break at scale."""
    return table(spark, sf, "documents").select("doc_id", "lang").join(table(spark, sf, "labels"), "doc_id").groupBy("lang").agg(F.sum("quality").alias("good"), F.count("*").alias("n"))


@query("join_sort_merge_orders", "SELECT o_orderkey, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def _(spark, sf):
    o, li = table(spark, sf, "orders").select("o_orderkey"), table(spark, sf, "lineitem").select("l_orderkey", "l_extendedprice", "l_discount")
    return o.hint("merge").join(li, o.o_orderkey == li.l_orderkey).groupBy("o_orderkey").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


@query("join_shuffle_hash", "SELECT c_mktsegment, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def _(spark, sf):
    o, c = table(spark, sf, "orders").select("o_custkey"), table(spark, sf, "customer").select("c_custkey", "c_mktsegment")
    return o.join(c.hint("shuffle_hash"), o.o_custkey == c.c_custkey).groupBy("c_mktsegment").agg(F.count("*").alias("orders"))


@query("join_nested_loop_theta", "SELECT a.r_regionkey AS r, b.n_nationkey AS n FROM region a JOIN nation b ON b.n_nationkey > a.r_regionkey * 5")
def _(spark, sf):
    a, b = table(spark, sf, "region").select(F.col("r_regionkey").alias("r")), table(spark, sf, "nation").select(F.col("n_nationkey").alias("n"))
    return a.join(b.hint("shuffle_replicate_nl"), F.col("n") > F.col("r") * 5)


@query("join_left_outer_unlabelled", "SELECT lang, count(*) FILTER (WHERE quality IS NULL) AS unlabelled FROM documents LEFT JOIN labels USING (doc_id) GROUP BY 1")
def _(spark, sf):
    d = table(spark, sf, "documents").select("doc_id", "lang").join(table(spark, sf, "labels"), "doc_id", "left")
    return d.groupBy("lang").agg(F.count_if(F.col("quality").isNull()).alias("unlabelled"))


@query("join_semi_labelled", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def _(spark, sf):
    return table(spark, sf, "documents").select("doc_id").join(table(spark, sf, "labels"), "doc_id", "left_semi")


@query("join_anti_unlabelled", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def _(spark, sf):
    return table(spark, sf, "documents").select("doc_id").join(table(spark, sf, "labels"), "doc_id", "left_anti")


def _vocabulary(spark, sf, lang):
    w = F.explode(F.split("text", " "))
    return texts(spark, sf).where(F.col("lang") == lang).select(w.alias("word")).where("word <> ''")


_VOC = "(SELECT unnest(string_split(text, ' ')) AS word FROM documents WHERE lang = '{}')"
_DE, _FR = (f"SELECT DISTINCT word FROM {_VOC.format(x)} WHERE word <> ''" for x in ("de", "fr"))


@query("join_full_outer_vocab", f"SELECT coalesce(a.word, b.word) AS word, a.word IS NOT NULL AS in_de, b.word IS NOT NULL AS in_fr FROM ({_DE}) a FULL JOIN ({_FR}) b ON a.word = b.word")
def _(spark, sf):
    a, b = (_vocabulary(spark, sf, x).distinct().withColumn(f"in_{x}", F.lit(True)) for x in ("de", "fr"))
    return a.join(b, "word", "full").fillna(False, ["in_de", "in_fr"])


@query("join_anti_leak", "SELECT doc_id FROM documents d WHERE doc_id % 5 = 0 AND NOT EXISTS (SELECT 1 FROM documents t WHERE t.doc_id % 5 <> 0 AND t.text = d.text)")
def _(spark, sf):
    from ..sources.splits import split, without_leaks

    train, test = split(table(spark, sf, "documents"))
    return without_leaks(test, train).select("doc_id")


@query("join_range_bands", "WITH b AS (SELECT * FROM (VALUES ('a', 0, 99), ('b', 100, 999), ('c', 1000, 9999), ('d', 10000, 1000000000)) t(band, lo, hi)) SELECT band, count(*) AS docs FROM documents JOIN b ON n_chars BETWEEN lo AND hi GROUP BY 1")
def _(spark, sf):
    bands = spark.createDataFrame([("a", 0, 99), ("b", 100, 999), ("c", 1000, 9999), ("d", 10000, 1000000000)], "band string, lo long, hi long")
    d = table(spark, sf, "documents").select("n_chars")
    return d.join(F.broadcast(bands), F.col("n_chars").between(F.col("lo"), F.col("hi"))).groupBy("band").agg(F.count("*").alias("docs"))


@query("join_interval_events", "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 10 MINUTE WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def _(spark, sf):
    """Equal user and, so that each side meets few rows, equal or neighbouring slot of ten minutes."""
    e = table(spark, sf, "events").select("event_id", "ts", "user_id", "event_type")
    slot = lambda c: F.floor(F.unix_micros(c.cast("timestamp")) / 600_000_000)
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("click"), "user_id", F.col("ts").alias("t0"), F.explode(F.array(slot(F.col("ts")), slot(F.col("ts")) + 1)).alias("slot"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", F.col("ts").alias("t1"), slot(F.col("ts")).alias("slot"))
    return a.join(b, ["user_id", "slot"]).where("t1 BETWEEN t0 AND t0 + INTERVAL 10 MINUTES").select("click", "purchase")


@query("join_asof_events", "SELECT p.event_id AS purchase, (SELECT max_by(v.event_id, (v.ts, v.event_id)) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts < p.ts) AS view FROM events p WHERE p.event_type = 'purchase'")
def _(spark, sf):
    """The last view before each purchase: one shuffle by user and a running last value, no join."""
    e = table(spark, sf, "events").where("event_type IN ('view', 'purchase')")
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    view = F.max(F.when(F.col("event_type") == "view", F.struct("ts", "event_id"))).over(w)
    return e.withColumn("v", view).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("v.event_id").alias("view"))


@query("join_cross_tests_pairs", "SELECT item_id, lang FROM benchmark, (SELECT DISTINCT lang FROM documents)")
def _(spark, sf):
    return table(spark, sf, "benchmark").select("item_id").crossJoin(F.broadcast(table(spark, sf, "documents").select("lang").distinct()))


# --- aggregates


@query("agg_basic", "SELECT lang, count(*) AS n, round(avg(n_chars), 6) AS mean, min(n_chars) AS low, max(n_chars) AS high, round(stddev(n_chars), 4) AS sd FROM documents GROUP BY 1")
def _(spark, sf):
    c = "n_chars"
    return table(spark, sf, "documents").groupBy("lang").agg(F.count("*").alias("n"), F.round(F.avg(c), 6).alias("mean"), F.min(c).alias("low"), F.max(c).alias("high"), F.round(F.stddev(c), 4).alias("sd"))


@query("agg_conditional", "SELECT source, count(*) FILTER (WHERE lang = 'en') AS en, count(*) FILTER (WHERE n_chars > 1000) AS long FROM documents GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "documents").groupBy("source").agg(F.count_if(F.col("lang") == "en").alias("en"), F.count_if(F.col("n_chars") > 1000).alias("long"))


@query("agg_distinct", "SELECT lang, count(DISTINCT source) AS sources, count(DISTINCT text) AS texts FROM documents GROUP BY 1")
def _(spark, sf):
    """Texts are told apart by a 128-bit digest, so that the shuffle doesn't carry them."""
    d = table(spark, sf, "documents").select("lang", "source", F.md5("text").alias("digest"))
    return d.groupBy("lang").agg(F.countDistinct("source").alias("sources"), F.countDistinct("digest").alias("texts"))


@query("agg_approx_distinct", "SELECT true AS close")
def _(spark, sf):
    keys = byte_gram_counts(texts(spark, sf).select("lang", F.encode("text", "utf-8").alias("bytes")), "lang").select("gram_key")
    both = keys.agg(F.approx_count_distinct("gram_key", 0.02).alias("a"), F.countDistinct("gram_key").alias("e"))
    return both.select((F.abs(F.col("a") - F.col("e")) <= 0.06 * F.col("e")).alias("close"))


@query("agg_percentile", "SELECT lang, quantile_cont(n_chars, 0.5)::DOUBLE AS median FROM documents GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "documents").groupBy("lang").agg(F.percentile("n_chars", 0.5).alias("median"))


@query("agg_grouping_sets", "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def _(spark, sf):
    d = table(spark, sf, "documents").select("lang", "source")
    return d.groupingSets([["lang"], ["source"], []], "lang", "source").agg(F.count("*").alias("n"))


@query("agg_rollup_lang_source", "SELECT lang, source, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY ROLLUP (lang, source)")
def _(spark, sf):
    return table(spark, sf, "documents").rollup("lang", "source").agg(F.sum("n_chars").alias("chars"))


@query("agg_cube_lang_band", "SELECT lang, long, count(*) AS n FROM (SELECT lang, (n_chars > 1000)::INTEGER::VARCHAR AS long FROM documents) GROUP BY CUBE (lang, long)")
def _(spark, sf):
    return table(spark, sf, "documents").select("lang", (F.col("n_chars") > 1000).cast("int").cast("string").alias("long")).cube("lang", "long").agg(F.count("*").alias("n"))


@query("agg_pivot", "SELECT source, count(*) FILTER (WHERE lang = 'de') AS de, count(*) FILTER (WHERE lang = 'en') AS en, count(*) FILTER (WHERE lang = 'es') AS es, count(*) FILTER (WHERE lang = 'fr') AS fr FROM documents GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "documents").groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).agg(F.count("lang")).fillna(0)


@query("agg_max_by", "SELECT lang, max_by(doc_id, (n_chars, -doc_id)) AS longest FROM documents GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "documents").groupBy("lang").agg(F.max_by("doc_id", F.struct("n_chars", -F.col("doc_id"))).alias("longest"))


@query("agg_collect_map", "SELECT lang, count(DISTINCT source) AS entries FROM documents GROUP BY 1")
def _(spark, sf):
    counts = table(spark, sf, "documents").groupBy("lang", "source").agg(F.count("*").alias("n"))
    return counts.groupBy("lang").agg(F.map_from_entries(F.collect_list(F.struct("source", "n"))).alias("m")).select("lang", F.size("m").cast("long").alias("entries"))


# --- windows


@query("win_ranking", "SELECT doc_id, row_number() OVER w AS rn, rank() OVER (PARTITION BY lang ORDER BY n_chars DESC) AS rk, dense_rank() OVER (PARTITION BY lang ORDER BY n_chars DESC) AS dr, round(percent_rank() OVER (PARTITION BY lang ORDER BY n_chars DESC), 6) AS pr, ntile(4) OVER w AS quarter FROM documents WINDOW w AS (PARTITION BY lang ORDER BY n_chars DESC, doc_id)")
def _(spark, sf):
    w, tied = Window.partitionBy("lang").orderBy(F.desc("n_chars"), "doc_id"), Window.partitionBy("lang").orderBy(F.desc("n_chars"))
    return table(spark, sf, "documents").select("doc_id", F.row_number().over(w).alias("rn"), F.rank().over(tied).alias("rk"), F.dense_rank().over(tied).alias("dr"), F.round(F.percent_rank().over(tied), 6).alias("pr"), F.ntile(4).over(w).alias("quarter"))


@query("win_lag_lead", "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf, "events").select("event_id", F.lag("value").over(w).alias("before"), F.lead("value").over(w).alias("after"))


@query("win_rows_frame", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS moving FROM events")
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    return table(spark, sf, "events").select("event_id", F.round(F.sum("value").over(w), 4).alias("moving"))


@query("win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS recent FROM events")
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)
    return table(spark, sf, "events").select("event_id", F.count("*").over(w).alias("recent"))


@query("win_margin", "SELECT source, max(CASE WHEN k = 1 THEN n END) - coalesce(max(CASE WHEN k = 2 THEN n END), 0) AS margin FROM (SELECT source, n, row_number() OVER (PARTITION BY source ORDER BY n DESC, lang) AS k FROM (SELECT source, lang, count(*) AS n FROM documents GROUP BY 1, 2)) GROUP BY 1")
def _(spark, sf):
    counts = table(spark, sf, "documents").groupBy("source", "lang").agg(F.count("*").alias("n"))
    ranked = counts.withColumn("k", F.row_number().over(Window.partitionBy("source").orderBy(F.desc("n"), "lang")))
    return ranked.groupBy("source").agg((F.max(F.when(F.col("k") == 1, F.col("n"))) - F.coalesce(F.max(F.when(F.col("k") == 2, F.col("n"))), F.lit(0))).alias("margin"))


@query("win_islands", "SELECT user_id, event_type, min(event_id) AS first, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS run FROM (SELECT *, CASE WHEN event_type IS NOT DISTINCT FROM lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, run, event_type")
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    runs = table(spark, sf, "events").withColumn("new", F.when(F.col("event_type").eqNullSafe(F.lag("event_type").over(w)), 0).otherwise(1)).withColumn("run", F.sum("new").over(w))
    return runs.groupBy("user_id", "run", "event_type").agg(F.min("event_id").alias("first"), F.count("*").alias("n")).drop("run")


# --- order and sets


@query("sort_limit_offset", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 20 OFFSET 10")
def _(spark, sf):
    return table(spark, sf, "documents").select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").offset(10).limit(20)


@query("sort_global", "SELECT doc_id, row_number() OVER (ORDER BY n_chars DESC, doc_id) AS place FROM documents")
def _(spark, sf):
    """Places in the global order without a single-partition window: range partitions, their sizes, places within."""
    d = table(spark, sf, "documents").select("doc_id", "n_chars").repartitionByRange(F.desc("n_chars"), F.asc("doc_id")).sortWithinPartitions(F.desc("n_chars"), "doc_id")
    d = d.withColumn("m", F.monotonically_increasing_id()).withColumn("part", F.shiftright("m", 33))
    sizes = d.groupBy("part").agg(F.count("*").alias("n"), F.min("m").alias("m0"))
    before = sizes.select("part", "m0", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    return d.join(F.broadcast(before), "part").select("doc_id", (F.col("m") - F.col("m0") + F.col("before") + 1).alias("place"))


@query("topk_per_group", "SELECT lang, doc_id FROM (SELECT lang, doc_id, row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS k FROM documents) WHERE k <= 3")
def _(spark, sf):
    w = Window.partitionBy("lang").orderBy(F.desc("n_chars"), "doc_id")
    return table(spark, sf, "documents").select("lang", "doc_id", F.row_number().over(w).alias("k")).where("k <= 3").drop("k")


@query("set_union", f"{_DE} UNION {_FR}")
def _(spark, sf):
    return _vocabulary(spark, sf, "de").unionByName(_vocabulary(spark, sf, "fr")).distinct()


@query("set_intersect", f"{_DE} INTERSECT {_FR}")
def _(spark, sf):
    return _vocabulary(spark, sf, "de").intersect(_vocabulary(spark, sf, "fr"))


@query("set_except", f"{_DE} EXCEPT {_FR}")
def _(spark, sf):
    return _vocabulary(spark, sf, "de").subtract(_vocabulary(spark, sf, "fr"))


@query("set_except_all", "SELECT lang FROM documents EXCEPT ALL SELECT lang FROM documents WHERE doc_id % 2 = 0")
def _(spark, sf):
    d = table(spark, sf, "documents")
    return d.select("lang").exceptAll(d.where("doc_id % 2 = 0").select("lang"))


@query("set_intersect_all", "SELECT lang FROM documents INTERSECT ALL SELECT lang FROM documents WHERE doc_id % 2 = 0")
def _(spark, sf):
    d = table(spark, sf, "documents")
    return d.select("lang").intersectAll(d.where("doc_id % 2 = 0").select("lang"))

