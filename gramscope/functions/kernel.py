"""Scoring in one narrow Arrow pass: grams, pruning, all sums and measures of a text against all models.

The models become one sorted array of gram keys and dense matrices (grams x models). A text is a sparse vector over these
rows; its sums over shared grams are products of vector and matrix. Nothing is shuffled and nothing grows with the data:
the matrices have the size of the models.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import IdentifyConfig
from ..plans.measures import MEASURES, SUMS, TIE_DECIMALS, best_is_max, needed, value
from ..plans.models import ModelSet
from ..sources.encodings import read_as
from .grams import char_counter, counted, top_grams, word_counter

ALL = frozenset(SUMS)


class Table(NamedTuple):
    """Models of one kind as matrices over their grams; 0 where a model lacks a gram."""

    q: np.ndarray
    lq: np.ndarray
    rank: np.ndarray
    has: np.ndarray
    totals: dict[str, np.ndarray]

    @staticmethod
    def of(at: np.ndarray, column: np.ndarray, prob: np.ndarray, rank: np.ndarray, grams: int, pairs: int) -> Table:
        q, s = np.zeros((grams, pairs)), np.zeros((grams, pairs))
        q[at, column], s[at, column] = prob, rank
        has = q > 0
        lq = np.log(np.where(has, q, 1.0))
        return Table(q, lq, s, has.astype(float), {"n": has.sum(0).astype(float), "s": q.sum(0), "k": lq.sum(0), "h": (q * lq).sum(0)})

    def sums(self, rows: np.ndarray, p: np.ndarray, r: np.ndarray, names: frozenset[str] = ALL, columns: np.ndarray | None = None) -> dict[str, np.ndarray]:
        """The sums over shared grams for a test whose grams are in the given rows, by model: those named, for all models or the
        given ones."""
        take = (lambda m: m[rows]) if columns is None else (lambda m: m[np.ix_(rows, columns)])
        lp = np.log(p)
        q = take(self.q) if names & {"q", "q_lp", "q_lq", "q_ratio"} else None
        lq = take(self.lq) if names & {"lq", "p_lq", "q_lq", "p_ratio", "q_ratio", "gap"} else None
        has = take(self.has) if names & {"i", "lp", "p", "p_lp", "p_ratio", "rank", "gap"} else None
        with np.errstate(divide="ignore", invalid="ignore"):
            inverse = np.where((has > 0) & (lq != 0), 1 / lq, 0.0) if "p_ratio" in names else None
            over = np.where(lp != 0, 1 / lp, 0.0)
        of = {
            "i": lambda: has.sum(0), "lp": lambda: lp @ has, "lq": lambda: lq.sum(0), "p": lambda: p @ has, "q": lambda: q.sum(0), "p_lq": lambda: p @ lq, "q_lp": lambda: lp @ q, "p_lp": lambda: (p * lp) @ has,
            "q_lq": lambda: (q * lq).sum(0), "p_ratio": lambda: (p * lp) @ inverse, "q_ratio": lambda: over @ (q * lq), "rank": lambda: (np.abs(take(self.rank) - r[:, None]) * has).sum(0),
            "gap": lambda: (np.abs(lp[:, None] - lq) * has).sum(0),
        }
        return {n: of[n]() for n in names}


def pruned(keys: np.ndarray, counts: np.ndarray, keep: int, base: str = "retained", ranks: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Keys, probabilities and ranks of the most frequent grams; keys ascend, so ties go to the smaller. Without ranks the
    grams come in the order of keys and nothing is sorted."""
    if ranks:
        order = np.argsort(-counts, kind="stable")[:keep]
    elif len(counts) > keep:
        more = np.cumsum(np.bincount(counts.astype(np.int64))[::-1])[::-1]  # grams of each count or above
        least = int(np.flatnonzero(more >= keep)[-1])
        above = more[least + 1] if least + 1 < len(more) else 0
        at = np.flatnonzero(counts == least)[: keep - int(above)]
        order = np.sort(np.concatenate([np.flatnonzero(counts > least), at]))
    else:
        order = slice(None)
    k, c = keys[order], counts[order].astype(float)
    if base == "order":
        n = keys >> 56
        c = c / np.bincount(n, weights=counts)[k >> 56]
    else:
        c = c / (c.sum() if base == "retained" else counts.sum())
    return k, c, np.arange(1, len(k) + 1, dtype=float)


def probe_totals(p: np.ndarray) -> dict[str, float]:
    lp = np.log(p)
    return {"n": float(len(p)), "s": p.sum(), "k": lp.sum(), "h": (p * lp).sum()}


class Scorer:
    """Models on a worker, ready to score bytes."""

    def __init__(self, cfg: IdentifyConfig, pairs: list[str], byte: list[tuple], word: list[tuple]):
        self.cfg, self.pairs = cfg, pairs
        column = {p: i for i, p in enumerate(pairs)}
        cols = lambda rows: (np.array([column[r[0]] for r in rows], int), np.array([r[2] for r in rows], float), np.array([r[3] for r in rows], float))
        self.chars: dict[str, int] = {}
        if cfg.unit == "char":
            self.keys = np.zeros(0, np.int64)
            at = np.array([self.chars.setdefault(g, len(self.chars)) for _, g, *_ in byte], int)
            grams = len(self.chars)
        else:
            byte = [r for r in byte if len(r[1]) <= 14]  # longer ones, from a store as text, match no byte gram
            self.keys, at = np.unique(np.array([(len(g) // 2 << 56) | int(g, 16) for _, g, *_ in byte], np.int64), return_inverse=True)
            grams = len(self.keys)
        self.byte = Table.of(at, *cols(byte), grams, len(pairs))
        self.number: dict[str, int] = {}
        at = np.array([self.number.setdefault(g, len(self.number)) for _, g, *_ in word], int)
        self.word = Table.of(at, *cols(word), len(self.number), len(pairs)) if word else None

    @staticmethod
    def collect(models: ModelSet) -> Scorer:
        """The models brought to the driver: pairs x grams kept, whatever the size of the data."""
        rows = lambda df: [tuple(r) for r in df.select("pair", "gram", "prob", "rank").collect()]
        byte = rows(models.byte)
        return Scorer(models.cfg, sorted({r[0] for r in byte}), byte, rows(models.word) if models.word is not None else [])

    def byte_sums(self, data: bytes, names: frozenset[str] = ALL) -> tuple[dict[str, np.ndarray], dict[str, float]] | None:
        if self.cfg.unit == "char":
            return self._text_sums(char_counter(data.decode("utf-8", "replace"), self.cfg.max_n), self.cfg.keep_c, self.chars, self.byte, names)
        k, p, r = pruned(*counted(np.frombuffer(data, np.uint8), self.cfg.max_n), self.cfg.keep_c, self.cfg.prob_base, "rank" in names)
        if not len(k):
            return None
        at = np.minimum(np.searchsorted(self.keys, k), len(self.keys) - 1)
        hit = self.keys[at] == k if len(self.keys) else np.zeros(len(k), bool)
        return self.byte.sums(at[hit], p[hit], r[hit], names), probe_totals(p)

    def word_sums(self, text: str, names: frozenset[str] = ALL, columns: np.ndarray | None = None) -> tuple[dict[str, np.ndarray], dict[str, float]] | None:
        if self.word is None:
            return None
        return self._text_sums(word_counter(text, self.cfg.max_w), self.cfg.keep_w, self.number, self.word, names, columns)

    def _text_sums(self, counters: list, keep: int, number: dict[str, int], table: Table, names: frozenset[str], columns: np.ndarray | None = None) -> tuple[dict[str, np.ndarray], dict[str, float]] | None:
        grams, p, order = top_grams(counters, keep)
        if not grams:
            return None
        if self.cfg.prob_base == "order":
            p = p / np.array([sum(c.values()) for c in counters], float)[order]
        else:
            p = p / (p.sum() if self.cfg.prob_base == "retained" else sum(sum(c.values()) for c in counters))
        rows = [(number[g], i) for i, g in enumerate(grams) if g in number]
        at, i = np.array([x for x, _ in rows], int), np.array([x for _, x in rows], int)
        return table.sums(at, p[i], i + 1.0, names, columns), probe_totals(p)

    def values(self, got: tuple[dict, dict], name: str, preset: str, keep: int, table: Table, columns: np.ndarray | None = None) -> np.ndarray:
        own = table.totals if columns is None else {k: v[columns] for k, v in table.totals.items()}
        return np.broadcast_to(np.asarray(value(name, preset, got[0], got[1], own, self.cfg.floor, keep), float), own["n"].shape)

    def similarities(self, data: bytes, name: str, preset: str) -> np.ndarray | None:
        """Byte scores against all models."""
        got = self.byte_sums(data, needed(name, preset))
        return None if got is None else self.values(got, name, preset, self.cfg.keep_c, self.byte)

    def word_similarities(self, data: bytes, c: np.ndarray, short: np.ndarray, name: str, preset: str) -> np.ndarray:
        """Word scores against the models of the shortlist; 0 for a text without words."""
        got = None if self.word is None else self.word_sums(self.read(data, c, name, preset), needed(name, preset), short)
        return np.zeros(len(short)) if got is None else np.nan_to_num(self.values(got, name, preset, self.cfg.keep_w, self.word, short), nan=0.0)

    def read(self, data: bytes, c: np.ndarray, name: str, preset: str) -> str:
        """The text for the word models: UTF-8, or what the byte score takes it for."""
        if self.cfg.word_reading == "utf-8":
            return data.decode("utf-8", "replace")
        return read_as(data, self.pairs[self.shortlist(c, name, preset, 1)[0]].partition("::")[2])

    def shortlist(self, c: np.ndarray, name: str, preset: str, t: int, allowed: np.ndarray | None = None) -> np.ndarray:
        """The t best pairs, best first; ties go to the smaller name."""
        sign = 1.0 if best_is_max(name, preset) else -1.0
        directed = np.where(np.isnan(c), -np.inf, np.round(sign * c, TIE_DECIMALS))
        if allowed is not None:
            directed = np.where(allowed, directed, -np.inf)
        short = np.argsort(-directed, kind="stable")[:t]
        return short if allowed is None else short[directed[short] > -np.inf]

    def choose(self, data: bytes, cfg: IdentifyConfig, allowed: np.ndarray | None = None) -> list[tuple[int, float]]:
        """(pair, score) of the shortlist, best first; ties go to the smaller pair name."""
        c = self.similarities(data, cfg.measure, cfg.preset)
        if c is None:
            return []
        short = np.sort(self.shortlist(c, cfg.measure, cfg.preset, cfg.t, allowed))
        total = c[short]
        if cfg.a and len(short):
            total = total + cfg.a * self.word_similarities(data, c, short, cfg.measure, cfg.preset)
        sign = 1.0 if best_is_max(cfg.measure, cfg.preset) else -1.0
        order = np.argsort(-np.where(np.isnan(total), -np.inf, np.round(sign * total, TIE_DECIMALS)), kind="stable")
        return [(int(short[i]), float(total[i])) for i in order]

    def answers(self, rows: list[tuple[str, int, bytes | None]], names: list[str], presets: tuple[str, ...], grid: list[tuple[float, int]]) -> Iterator[tuple]:
        """(size, pair, measure, preset, a, t, answer by bytes, answer with words, whether the truth was in the shortlist) of every
        (pair, size, bytes) and setting: sums text by text, all measures and choices for the batch at once."""
        names_ = frozenset().union(*(needed(name, preset) for name in names for preset in presets))
        byte = [self.byte_sums(data, names_) if data else None for *_, data in rows]
        some = [i for i, got in enumerate(byte) if got is not None]
        for i, got in enumerate(byte):
            if got is None:
                yield from ((rows[i][1], rows[i][0], name, preset, a, t, None, None, False) for name in names for preset in presets for a, t in grid)
        if not some:
            return
        guessed = self.cfg.word_reading == "guessed"
        text = None if guessed or self.word is None else [self.word_sums(rows[i][2].decode("utf-8", "replace"), names_) for i in some]
        stacked, at, m = _stack([byte[i] for i in some]), np.arange(len(some)), len(self.pairs)
        for name in names:
            for preset in presets:
                sign = 1.0 if best_is_max(name, preset) else -1.0
                c = np.broadcast_to(value(name, preset, *stacked, self.byte.totals, self.cfg.floor, self.cfg.keep_c), (len(some), m))
                order = np.argsort(-np.where(np.isnan(c), -np.inf, np.round(sign * c, TIE_DECIMALS)), axis=1, kind="stable")
                alone = order[:, 0]
                if guessed and self.word is not None:
                    text = [self.word_sums(read_as(rows[i][2], self.pairs[k].partition("::")[2]), names_) for i, k in zip(some, alone)]
                w = np.zeros((len(some), m))
                if text is not None and any(text):
                    have = [i for i, x in enumerate(text) if x]
                    w[have] = np.nan_to_num(np.broadcast_to(value(name, preset, *_stack([text[i] for i in have]), self.word.totals, self.cfg.floor, self.cfg.keep_w), (len(have), m)), nan=0.0)
                for a, t in grid:
                    short = np.sort(order[:, :t], axis=1)
                    score = np.round(sign * (np.take_along_axis(c, short, 1) + a * np.take_along_axis(w, short, 1)), TIE_DECIMALS)
                    best = short[at, np.argmax(np.where(np.isnan(score), -np.inf, score), axis=1)]
                    for i, one, two, near in zip(some, alone, best, short):
                        pair, size, _ = rows[i]
                        yield size, pair, name, preset, a, t, self.pairs[one], self.pairs[two], any(self.pairs[k] == pair for k in near)


def _stack(got: list[tuple[dict, dict]]) -> tuple[dict[str, np.ndarray], dict[str, np.ndarray]]:
    """Sums and totals of several texts as arrays, texts down."""
    return {k: np.stack([x[k] for x, _ in got]) for k in got[0][0]}, {k: np.array([[t[k]] for _, t in got]) for k in got[0][1]}


BATCH = 256
RESULT = "best_pair string, lang string, enc string, score double, margin double, status string"


def identify(df: DataFrame, models: ModelSet | Scorer, id_cols: list[str], col: str = "bytes", cfg: IdentifyConfig | None = None, known_lang: str | None = None, known_enc: str | None = None) -> DataFrame:
    """(ids, best_pair, lang, enc, score, margin, status) of each text, in one narrow pass.

    known_lang, known_enc: columns that restrict the candidates where they aren't null. status: ok, tie or empty;
    empty (no bytes or null) has null pair and score. margin: to the runner-up of the shortlist, null without one.
    """
    scorer = models if isinstance(models, Scorer) else Scorer.collect(models)
    cfg = cfg or scorer.cfg
    shared = df.sparkSession.sparkContext.broadcast(scorer)
    known = [F.col(c).cast("string").alias(f"__{n}") for c, n in ((known_lang, "lang"), (known_enc, "enc")) if c]
    kinds = [n for c, n in ((known_lang, 0), (known_enc, 1)) if c]
    ids = df.select(*id_cols).schema

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = shared.value
        parts = [p.partition("::")[::2] for p in s.pairs]
        for batch in batches:
            limits = [batch.column(len(id_cols) + 1 + i).to_pylist() for i in range(len(kinds))]
            out = []
            for row, data in enumerate(batch.column(len(id_cols)).to_pylist()):
                allowed = None
                for kind, limit in zip(kinds, limits):
                    if limit[row] is not None:
                        fits = np.array([p[kind] == limit[row] for p in parts])
                        allowed = fits if allowed is None else allowed & fits
                best = s.choose(data, cfg, allowed) if data else []
                if not best:
                    out.append((None, None, None, None, None, "empty"))
                    continue
                i, score = best[0]
                margin = abs(score - best[1][1]) if len(best) > 1 else None
                out.append((s.pairs[i], *parts[i], score, margin, "tie" if margin is not None and round(margin, TIE_DECIMALS) == 0 else "ok"))
            cols = list(zip(*out)) or [()] * 6
            kinds_ = (pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64(), pa.string())
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(id_cols)], *(pa.array(c, t) for c, t in zip(cols, kinds_))], [*id_cols, "best_pair", "lang", "enc", "score", "margin", "status"])

    if clash := {c.lower() for c in id_cols} & {"best_pair", "lang", "enc", "score", "margin", "status"}:
        raise ValueError(f"rename the id columns {sorted(clash)}: results have columns of these names")
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in ids) + ", " + RESULT
    return df.select(*id_cols, F.col(col).cast("binary").alias("__bytes"), *known).mapInArrow(kernel, schema)


CONFUSION = "size int, pair string, measure string, preset string, a double, t int, cn string, cwn string, short boolean, n long"


def confusions(fragments: DataFrame, scorer: Scorer, names: list[str] | None = None, presets: tuple[str, ...] = ("robust", "shared"), grid: list[tuple[float, int]] | None = None) -> DataFrame:
    """(size, pair, measure, preset, a, t, cn, cwn, short, n): how often a true pair gets which answer without and with words, and
    whether it was in the shortlist. Tasks count before anything is shuffled. fragments: (pair, size, bytes)."""
    names, cfg = names or list(MEASURES), scorer.cfg
    grid = grid or [(cfg.a, cfg.t)]
    shared = fragments.sparkSession.sparkContext.broadcast(scorer)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s, total = shared.value, {}
        for batch in batches:
            rows = list(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist()))
            for start in range(0, len(rows), BATCH):
                for key in s.answers(rows[start : start + BATCH], names, presets, grid):
                    total[key] = total.get(key, 0) + 1
        cols = list(zip(*((*k, n) for k, n in total.items()))) or [()] * 10
        kinds = (pa.int32(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.int32(), pa.string(), pa.string(), pa.bool_(), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], ["size", "pair", "measure", "preset", "a", "t", "cn", "cwn", "short", "n"])

    partial = fragments.select("pair", F.col("size").cast("int"), F.col("bytes").cast("binary")).mapInArrow(kernel, CONFUSION)
    return partial.groupBy("size", "pair", "measure", "preset", "a", "t", "cn", "cwn", "short").agg(F.sum("n").alias("n"))


def floor_is_low(models: ModelSet) -> bool:
    """Whether the floor doesn't exceed any probability kept, as the preset robust assumes."""
    least = models.byte.agg(F.min("prob")).first()[0]
    return least is None or math.log(models.cfg.floor) <= math.log(least)
