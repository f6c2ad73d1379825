"""The declarative part of the method in DuckDB SQL: gram counts, models, scores."""

from __future__ import annotations

import math

from .measures import MEASURES, TIE_DECIMALS, best_is_max

FLOOR = 1e-6
LN_FLOOR = math.log(FLOOR)


def _pieces(source: str, key: str, pieces: str, max_n: int, glue: str) -> str:
    """SELECT of (key, n, gram) over runs of pieces of each text; leads over flat rows, as substr reads from the start each time."""
    grams, joined = [], "b"
    for n in range(1, max_n + 1):
        grams.append(joined)
        joined += f" || '{glue}' || lead(b, {n}) OVER o"
    return f"""SELECT {key}, unnest(range(1, {max_n + 1}))::INTEGER AS n, unnest(grams) AS gram FROM (
        SELECT {key}, [{', '.join(grams)}] AS grams FROM (SELECT {key}, id, unnest(l) AS b, unnest(range(len(l))) AS pos FROM (SELECT {key}, row_number() OVER () AS id, {pieces} AS l FROM {source}))
        WINDOW o AS (PARTITION BY id ORDER BY pos))"""


def byte_grams(source: str, key: str, max_n: int = 4) -> str:
    """SELECT of (key, n, gram) over a source of (key, text) in UTF-8; gram is null where the text ends."""
    return _pieces(source, key, "regexp_extract_all(hex(encode(text)), '..')", max_n, "")


def word_grams(source: str, key: str, max_n: int = 3) -> str:
    """SELECT of (key, n, gram) of words."""
    return _pieces(source, key, "list_filter(regexp_split_to_array(text, '[ \\t\\r\\n]+'), lambda w: w <> '')", max_n, " ")


def char_grams(source: str, key: str, max_n: int = 4) -> str:
    return _pieces(source, key, "regexp_extract_all(text, '(?s).')", max_n, "")


def counts(grams: str, key: str) -> str:
    return f"SELECT {key}, n, gram, count(*) AS cnt FROM ({grams}) WHERE gram IS NOT NULL GROUP BY ALL"


def models(counted: str, key: str, keep: int, base: str = "retained", order: str = "gram") -> str:
    """(key, n, gram, cnt, prob, logp, rank), unrounded."""
    over = {"all": f"sum(cnt) OVER (PARTITION BY {key})", "order": f"sum(cnt) OVER (PARTITION BY {key}, n)", "retained": "0"}[base]
    ranked = f"SELECT *, row_number() OVER (PARTITION BY {key} ORDER BY cnt DESC, n, {order}) AS rank, {over} AS base0 FROM ({counted})"
    final = f"sum(cnt) OVER (PARTITION BY {key})" if base == "retained" else "base0"
    return f"SELECT {key}, n, gram, cnt, cnt / base AS prob, ln(cnt / base) AS logp, rank::INTEGER AS rank FROM (SELECT *, {final} AS base FROM ({ranked}) WHERE rank <= {keep})"


def totals(model: str, key: str) -> str:
    return f"SELECT {key}, count(*) AS n, sum(prob) AS s, sum(logp) AS k, sum(prob * logp) AS h, sum(cnt)::BIGINT AS cnt FROM ({model}) GROUP BY 1"


def accumulated(test: str, model: str) -> str:
    """WITH clauses up to z: the sums and totals of every test and pair."""
    return f"""
    p AS ({test}), q AS ({model}), pt AS ({totals('SELECT * FROM p', 'test_id')}), qt AS ({totals('SELECT * FROM q', 'pair')}),
    j AS (SELECT p.test_id, q.pair, p.prob AS a, p.logp AS la, p.rank AS r, q.prob AS b, q.logp AS lb, q.rank AS s FROM p JOIN q USING (gram)),
    x AS (SELECT test_id, pair, count(*) AS i, sum(la) AS lp, sum(lb) AS lq, sum(a) AS p, sum(b) AS q, sum(a*lb) AS p_lq, sum(b*la) AS q_lp, sum(a*la) AS p_lp, sum(b*lb) AS q_lq,
          sum(CASE WHEN lb = 0 THEN 0 ELSE a*la/lb END) AS p_ratio, sum(CASE WHEN la = 0 THEN 0 ELSE b*lb/la END) AS q_ratio, sum(abs(r - s)) AS rank, sum(abs(la - lb)) AS gap FROM j GROUP BY 1, 2),
    z AS (SELECT pt.test_id, qt.pair, pt.n AS tn, pt.s AS ts, pt.k AS tk, pt.h AS th, qt.n AS mn, qt.s AS ms, qt.k AS mk, qt.h AS mh,
          {', '.join(f'coalesce(x.{c}, 0) AS {c}' for c in ('i', 'lp', 'lq', 'p', 'q', 'p_lq', 'q_lp', 'p_lp', 'q_lq', 'p_ratio', 'q_ratio', 'rank', 'gap'))}
          FROM pt CROSS JOIN qt LEFT JOIN x ON x.test_id = pt.test_id AND x.pair = qt.pair)"""


F = f"({LN_FLOOR!r})"


def formula(name: str, preset: str, keep: int) -> str:
    """A measure over the columns of z, written on its own."""
    own = "2*(lp+lq)"
    robust = {
        "lpd": f"tk - tn*{F} - (lq - i*{F})", "alpd": f"-(tk - tn*{F} - (lq - i*{F}))", "alpd_absdiff": f"tk - tn*{F} + gap - (lp - i*{F})", "ce": f"{F}*ts + p_lq - {F}*p",
        "re": f"th/{F} + p_ratio - p_lp/{F}", "kl": f"th - {F}*ts - (p_lq - {F}*p)", "ct": f"{keep}*tn + rank - {keep}*i", "jc": f"tk + mk + {F}*(tn + mn - 2*i)",
        "mre": f"th/{F} + p_ratio - p_lp/{F} + mh/{F} + q_ratio - q_lq/{F}", "mce": f"{F}*(ts+ms) + p_lq - {F}*p + q_lp - {F}*q",
    }
    shared = {"lpd": "lp - lq", "alpd": "lq - lp", "alpd_absdiff": "gap", "ce": "p_lq", "re": "p_ratio", "kl": "p_lp - p_lq", "ct": "rank", "jc": "lp + lq", "mre": "p_ratio + q_ratio", "mce": "p_lq + q_lp"}
    both = {"jc_own": f"{own} - tk - mk", "dl": "2.0", "dl_own": f"{own} / nullif(tk + mk, 0)"}
    return f"({(both | (robust if preset == 'robust' else shared))[name]})::DOUBLE"


def all_formulas(preset: str, keep: int) -> str:
    return ", ".join(f"round({formula(n, preset, keep)}, 6) + 0.0 AS {n}" for n in MEASURES)


def best_first(score: str, name: str, preset: str) -> str:
    return f"round({'-' if best_is_max(name, preset) else ''}({score}), {TIE_DECIMALS}), pair"
