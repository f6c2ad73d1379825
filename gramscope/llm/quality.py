"""Quality and toxicity of documents by hierarchical empirical Bayes.

Two logistic models, for quality and for toxicity, read the tokens that tell most about the label (likelihood-ratio
test) and a few measures of form. They are fitted on at most ``sample`` labelled documents, those whose doc_id hashes
lowest. Their probabilities are the documents' evidence.

Hosts and paths get rates from the evidence of all their documents by grouped sums: a path's rate is drawn to its
host's, a host's to the global one, with prior weights estimated by moments from how far paths differ from their hosts and hosts
from the whole. A document's
posterior log odds are its own plus those by which its path, without the document itself, differs from the global rate.
Sparse sites thus stay near the global rate, and a bad host alone condemns no clean document.

Sites: of pages the URL's host and first path segment (:func:`classify_pages`, whose models learn from labelled documents);
of documents, which have no URL, the source and the language.

Defined results: null and empty texts have neither tokens nor form, and get the models' base rates. Null sites are one
site of their own. Without labels, or with labels of one class only, a model gives that class's smoothed share to all;
with no labels at all that is one half, and all documents are kept.
Rows that repeat are rows of their own; labels that repeat count once, conflicting ones as the larger. A null doc_id is
scored, never labelled. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.enhance import visible_text
from .common import chunks, cut, read, token_hashes

SAMPLE, TOKENS, RIDGE = 12_000, 512, 0.2
PRIOR_MIN, PRIOR_MAX = 2.0, 10_000.0
LEAST_RATIO = 16.0
FORM = 8
KEEP_QUALITY, KEEP_TOXIC = 0.5, 0.5
SCORED = "doc_id long, host string, path string, q double, t double"
_CLASS = np.zeros(256, np.int64)
_CLASS[list(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ")] = 1
_CLASS[list(b"0123456789")] = 2
_CLASS[list(b"!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~")] = 3
_CLASS[list(b" \t\r\n")] = 4


class Logistic(NamedTuple):
    """Weights of tokens (by sorted hash) and of form, and the intercept."""

    hashes: np.ndarray
    weights: np.ndarray
    form: np.ndarray
    center: np.ndarray
    scale: np.ndarray
    intercept: float


def form(texts: list[str | None], doc_tokens: np.ndarray, distinct: np.ndarray) -> np.ndarray:
    """Measures of form of each text: shares of bytes by class, of distinct tokens, length of tokens and text."""
    out = np.zeros((len(texts), FORM))
    for i, t in enumerate(texts):
        data = np.frombuffer(t.encode("utf-8", "surrogatepass"), np.uint8) if t else np.zeros(0, np.uint8)
        if len(data):
            share = np.bincount(_CLASS[data], minlength=5) / len(data)
            n = max(1, doc_tokens[i])
            out[i] = [*share[1:5], distinct[i] / n, min(len(data) / n, 50.0) / 10, np.log1p(doc_tokens[i]) / 5, 1.0]
    return out


def features(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, hash) of the distinct tokens of each text, and its form."""
    hashes, start = token_hashes(texts)
    n = np.diff(start)
    doc = np.repeat(np.arange(len(texts)), n)
    order = np.lexsort((hashes, doc))
    doc, hashes = doc[order], hashes[order]
    new = np.ones(len(doc), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (hashes[1:] != hashes[:-1])
    doc, hashes = doc[new], hashes[new]
    return doc, hashes, form(texts, n, np.bincount(doc, minlength=len(texts)))


def fit(doc: np.ndarray, hashes: np.ndarray, shape: np.ndarray, y: np.ndarray, n_tokens: int = TOKENS, ridge: float = RIDGE) -> Logistic:
    """Logistic model by iterated weighted least squares on the tokens with the largest likelihood ratio."""
    n, pos = len(y), y.sum()
    base = float(np.log((pos + 1) / (n - pos + 1)))
    none = Logistic(np.zeros(0, np.uint64), np.zeros(0), np.zeros(FORM), np.zeros(FORM), np.ones(FORM), base)
    if pos == 0 or pos == n:
        return none
    vocabulary, at = np.unique(hashes, return_inverse=True)
    has = np.bincount(at, minlength=len(vocabulary)).astype(float)
    good = np.bincount(at, weights=y[doc], minlength=len(vocabulary))

    def entropy(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(a > 0, a * np.log(a / (a + b)), 0) + np.where(b > 0, b * np.log(b / (a + b)), 0)

    ratio = 2 * (entropy(good, has - good) + entropy(pos - good, n - has - (pos - good)) - entropy(np.array(float(pos)), np.array(float(n - pos))))
    best = np.sort(np.argsort(-np.where(has >= 3, ratio, 0), kind="stable")[:n_tokens])
    best = best[(has[best] >= 3) & (ratio[best] > LEAST_RATIO)]
    column = np.full(len(vocabulary), -1)
    column[best] = np.arange(len(best))
    x = np.zeros((n, len(best) + FORM + 1))
    use = column[at] >= 0
    x[doc[use], column[at][use]] = 1
    center, scale = shape.mean(0), np.maximum(shape.std(0), 1e-3)
    x[:, len(best) : len(best) + FORM] = (shape - center) / scale
    x[:, -1] = 1
    w = np.zeros(x.shape[1])
    w[-1] = base
    penalty = np.full(len(w), ridge)
    penalty[-1] = 1e-6
    for _ in range(25):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        s = np.maximum(p * (1 - p), 1e-6)
        step = np.linalg.solve((x * s[:, None]).T @ x + np.diag(penalty), x.T @ (y - p) - penalty * w)
        w += np.clip(step, -3, 3)
        if np.abs(step).max() < 1e-4:
            break
    order = np.argsort(vocabulary[best])
    return Logistic(vocabulary[best][order], w[: len(best)][order], w[len(best) : -1], center, scale, float(w[-1]))


def logits(model: Logistic, doc: np.ndarray, hashes: np.ndarray, shape: np.ndarray) -> np.ndarray:
    out = model.intercept + ((shape - model.center) / model.scale) @ model.form
    if len(model.hashes):
        j = np.minimum(np.searchsorted(model.hashes, hashes), len(model.hashes) - 1)
        hit = model.hashes[j] == hashes
        out += np.bincount(doc[hit], weights=model.weights[j[hit]], minlength=len(shape))
    return out


def _training(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = batch.column("text").to_pylist()
        for part in chunks(texts, [len(t or "") for t in texts]):
            doc, hashes, shape = features(texts[part])
            ends = np.searchsorted(doc, np.arange(len(shape) + 1))
            y = batch.slice(part.start, part.stop - part.start)
            yield pa.RecordBatch.from_arrays([
                y.column("quality"), y.column("toxic"), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(hashes.view(np.int64))),
                pa.ListArray.from_arrays(pa.array(np.arange(len(shape) + 1) * FORM, pa.int32()), pa.array(shape.ravel())),
            ], ["quality", "toxic", "h", "f"])


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> tuple[Logistic, Logistic]:
    """Models of quality and of toxicity, from at most ``sample`` labelled documents. docs: (doc_id, text, ...)."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality"), F.col("toxic").cast("int").alias("toxic"))
    known = known.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.max("quality").alias("quality"), F.max("toxic").alias("toxic"))
    known = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    rows = docs.select("doc_id", "text").join(F.broadcast(known), "doc_id").select("quality", "toxic", "text")
    rows = rows.mapInArrow(_training, "quality int, toxic int, h array<long>, f array<double>").toArrow()
    h, shape = rows.column("h").combine_chunks(), np.array(rows.column("f").combine_chunks().flatten()).reshape(-1, FORM)
    size = np.array(h.value_lengths())
    doc, hashes = np.repeat(np.arange(len(size)), size), np.array(h.flatten(), np.int64).view(np.uint64)
    out = []
    for name in ("quality", "toxic"):
        y = rows.column(name).to_numpy().astype(float)
        some = ~np.isnan(y)
        number = np.cumsum(some) - 1
        use = some[doc] if len(doc) else np.zeros(0, bool)
        out.append(fit(number[doc[use]], hashes[use], shape[some], y[some]))
    return out[0], out[1]


def _score(models: tuple[Logistic, Logistic]):
    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, each = batch.column("text").to_pylist(), []
            for part in chunks(texts, [len(t or "") for t in texts]):
                got = features(texts[part])
                each.append([logits(m, *got) for m in models])
            q, t = (np.concatenate(x) for x in zip(*each)) if each else (np.zeros(0), np.zeros(0))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("host"), batch.column("path"), pa.array(q), pa.array(t)], ["doc_id", "host", "path", "q", "t"])

    return kernel


def _sigmoid(x: Column) -> Column:
    return 1 / (1 + F.exp(-x))


def _logit(p: Column) -> Column:
    p = F.least(F.greatest(p, F.lit(1e-6)), F.lit(1 - 1e-6))
    return F.log(p / (1 - p))


def prior_weight(rates: DataFrame) -> float:
    """Weight of the prior, in documents, from groups (n, s, v, m): n rates with the sum s and squared deviations v, around the
    rate m of what they belong to; moments of the beta-binomial."""
    r = rates.where("n > 1").agg(
        F.count("*").alias("groups"), F.sum("n").alias("n"), F.sum(F.col("n") * F.col("n")).alias("nn"),
        F.sum(F.col("n") * F.pow(F.col("s") / F.col("n") - F.col("m"), 2)).alias("between"), F.sum("v").alias("within"),
        F.sum(F.col("n") * F.col("m") * (1 - F.col("m"))).alias("total"),
    ).first()
    if not r["n"] or r["groups"] < 2:
        return PRIOR_MAX
    free = r["n"] - r["nn"] / r["n"]
    spread = (r["between"] - r["within"] / r["n"] * r["groups"]) / free if free > 0 else 0
    return float(min(max(r["total"] / r["n"] / spread - 1 if spread > 0 else PRIOR_MAX, PRIOR_MIN), PRIOR_MAX))


def posteriors(scored: DataFrame) -> DataFrame:
    """(doc_id, host, path, quality, toxicity) from (doc_id, host, path, q, t), the log odds of the models."""
    rows = scored.withColumn("pq", _sigmoid(F.col("q"))).withColumn("pt", _sigmoid(F.col("t")))
    sums = lambda *by: rows.groupBy(*by).agg(F.count("*").alias("n"), *[F.sum(f"p{x}").alias(f"s{x}") for x in "qt"], *[F.sum(F.col(f"p{x}") * F.col(f"p{x}")).alias(f"v{x}") for x in "qt"])
    paths = cut(sums("host", "path"))
    hosts = cut(paths.groupBy("host").agg(*[F.sum(c).alias(c) for c in ("n", "sq", "st", "vq", "vt")]))
    whole = hosts.agg(*[F.sum(c).alias(c) for c in ("n", "sq", "st")]).first()
    out, weight, mean = rows, {}, {}
    h = hosts.select(F.col("host").alias("h0"), *[F.col(c).alias(f"h{c}") for c in ("n", "sq", "st")])
    p = paths.select(F.col("host").alias("p0"), F.col("path").alias("p1"), *[F.col(c).alias(f"p_{c}") for c in ("n", "sq", "st", "vq", "vt")])
    sites = cut(p.join(h, p.p0.eqNullSafe(h.h0)))
    for x in "qt":
        mean[x] = (whole[f"s{x}"] or 0) / whole["n"] if whole["n"] else 0.5
        around = lambda n, s, v, m: (F.col(n).alias("n"), F.col(s).alias("s"), (F.col(v) - F.col(s) * F.col(s) / F.col(n)).alias("v"), m.alias("m"))
        weight["host", x] = prior_weight(hosts.select(*around("n", f"s{x}", f"v{x}", F.lit(mean[x]))))
        weight["path", x] = prior_weight(sites.select(*around("p_n", f"p_s{x}", f"p_v{x}", F.col(f"hs{x}") / F.col("hn"))))
    out = rows.join(sites, rows.host.eqNullSafe(sites.p0) & rows.path.eqNullSafe(sites.p1))
    for x, name in (("q", "quality"), ("t", "toxicity")):
        own = F.col(f"p{x}")
        host = (F.col(f"hs{x}") - own + weight["host", x] * mean[x]) / (F.col("hn") - 1 + weight["host", x])
        path = (F.col(f"p_s{x}") - own + weight["path", x] * host) / (F.col("p_n") - 1 + weight["path", x])
        out = out.withColumn(name, _sigmoid(F.col(x) + _logit(path) - _logit(F.lit(mean[x]))))
    return out.select("doc_id", "host", "path", "quality", "toxicity")


def classify(docs: DataFrame, labels: DataFrame, host: Column, path: Column, text_col: str = "text", id_col: str = "doc_id", sample: int = SAMPLE) -> DataFrame:
    """(doc_id, host, path, quality, toxicity, keep) of every document."""
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), host.cast("string").alias("host"), path.cast("string").alias("path"))
    return _kept(docs, train(docs, labels, sample))


def _kept(rows: DataFrame, models: tuple[Logistic, Logistic]) -> DataFrame:
    scored = cut(rows.mapInArrow(_score(models), SCORED))
    return posteriors(scored).withColumn("keep", (F.col("quality") >= KEEP_QUALITY - 1e-9) & (F.col("toxicity") <= KEEP_TOXIC + 1e-9))


def page_site(url: str = "url") -> tuple[Column, Column]:
    """Host and first path segment of a URL column."""
    return F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.\-]*://([^/?#]*)", 1)), F.regexp_extract(url, r"^[^:]*://[^/?#]*/([^/?#]*)", 1)


def classify_pages(pages: DataFrame, docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """(page_id, host, path, quality, toxicity, keep) of every page (page_id, url, html) by its visible text. A URL without host
    or path has empty ones."""
    host, path = page_site()
    rows = pages.select(F.col("page_id").cast("long").alias("doc_id"), visible_text(F.col("html").cast("string")).alias("text"), host.alias("host"), path.alias("path"))
    known = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return _kept(rows, train(known, labels, sample)).withColumnRenamed("doc_id", "page_id")


def page_quality(spark, sf_dir: str) -> DataFrame:
    return classify_pages(read(spark, sf_dir, "pages"), read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


def op7_quality_classifier(spark, sf_dir: str) -> DataFrame:
    return classify(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"), F.col("source"), F.col("lang"))
