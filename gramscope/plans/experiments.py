"""The experiments in DuckDB SQL: texts in all encodings, fragments, models, and the answers of every measure without and with words.

A text in an encoding is a string of hex digits. The SQL follows the definitions, not the kernel: encoders character by
character, grams by windows over rows, sums by joins, choices by row numbers. It holds for texts of characters up to U+00FF without
the range U+0080 to U+00BF, which is what the tables have; there an ill-formed byte is one U+FFFD.
"""

from __future__ import annotations

from ..config import IdentifyConfig
from ..sources import encodings as enc
from ..sources import splits
from . import oracles
from .measures import MEASURES, needed

CFG = IdentifyConfig()
PAIRS = " UNION ALL ".join(f"SELECT '{lang}' AS lang, '{e}' AS enc" for e, langs in enc.LANGUAGES.items() for lang in langs)
_CHARS = "regexp_extract_all(text, '(?s).')"


def _hex(code: str) -> str:
    return f"array_to_string(list_transform({_CHARS}, lambda c: {code}), '')"


def _roman() -> str:
    out = "text"
    for letter, plain in enc.ACCENTS.items():
        out = f"replace({out}, '{letter}', '{plain}')"
    return f"hex(encode(regexp_replace({out}, '[^\\x00-\\x7f]', '?', 'g')))"


_SINGLE = "CASE WHEN unicode(c) > 255 THEN '3F' ELSE printf('%02X', unicode(c)) END"
ENCODED = {
    "utf-8": "hex(encode(text))",
    "iso-8859-1": _hex(_SINGLE),
    "utf-16le": _hex("printf('%02X%02X', unicode(c) & 255, unicode(c) >> 8)"),
    "font8": _hex("CASE WHEN unicode(c) > 255 THEN '3F' WHEN unicode(c) >= 192 THEN printf('%02X', unicode(c) - 64) ELSE printf('%02X', unicode(c)) END"),
    "roman7": _roman(),
}


def encoded(source: str) -> str:
    """(doc_id, pair, e, hx) from (doc_id, lang, text)."""
    return " UNION ALL ".join(
        f"SELECT doc_id, lang || '::{e}' AS pair, '{e}' AS e, {ENCODED[e]} AS hx FROM {source} WHERE lang IN ({', '.join(repr(x) for x in langs)})" for e, langs in enc.LANGUAGES.items()
    )


def fragments(coded: str, sizes: tuple[int, ...]) -> str:
    """(test_id, pair, e, size, hx) of pieces of each size in bytes; 0 is the whole text."""
    each = " UNION ALL ".join(
        f"SELECT pair, e, 0::INTEGER AS size, hx FROM {coded} WHERE hx <> ''" if s == 0
        else f"SELECT pair, e, {s}::INTEGER AS size, unnest(regexp_extract_all(hx, '.{{{2 * s}}}')) AS hx FROM {coded}" if s <= 500
        else f"SELECT pair, e, {s}::INTEGER AS size, unnest(list_transform(range(0, length(hx) // {2 * s}), lambda i: substring(hx, i * {2 * s} + 1, {2 * s}))) AS hx FROM {coded}"
        for s in sizes
    )
    return f"SELECT row_number() OVER () AS test_id, * FROM ({each})"


def decoded(table: str) -> str:
    """The rows of a table with hx read as UTF-8, what is ill-formed replaced, as text."""
    bad = "�"
    byte = f"CASE WHEN b >= '80' THEN '{bad}' ELSE chr(('0x' || b)::INTEGER) END"
    single = f"array_to_string(list_transform(regexp_extract_all(hx, '..'), lambda b: {byte}), '')"
    head = "CASE WHEN hx >= '80' AND hx < 'C0' THEN 2 ELSE 0 END"
    tail = "CASE WHEN right(hx, 2) >= 'C0' THEN 2 ELSE 0 END"
    valid = f"CASE WHEN {head} > 0 THEN '{bad}' ELSE '' END || decode(unhex(substring(hx, {head} + 1, length(hx) - {head} - {tail}))) || CASE WHEN {tail} > 0 AND length(hx) > {head} THEN '{bad}' ELSE '' END"
    return f"SELECT * EXCLUDE (hx), {valid} AS text FROM {table} WHERE e = 'utf-8' UNION ALL SELECT * EXCLUDE (hx), {single} AS text FROM {table} WHERE e <> 'utf-8'"


def _grams(source: str, key: str, kind: str, order: int) -> str:
    if kind == "c":
        return oracles._pieces(source, key, "regexp_extract_all(hx, '..')", order, "")
    return oracles.word_grams(source, key, order)


def _pruned(source: str, key: str, kind: str, cfg: IdentifyConfig) -> str:
    order, keep, by = (cfg.max_n, cfg.keep_c, "gram") if kind == "c" else (cfg.max_w, cfg.keep_w, "hex(encode(gram))")
    return oracles.models(oracles.counts(_grams(source, key, kind, order), key), key, keep, cfg.prob_base, by)


_TERMS = {
    "i": "count(*)", "lp": "sum(la)", "lq": "sum(lb)", "p": "sum(a)", "q": "sum(b)", "p_lq": "sum(a*lb)", "q_lp": "sum(b*la)", "p_lp": "sum(a*la)", "q_lq": "sum(b*lb)",
    "p_ratio": "sum(CASE WHEN lb = 0 THEN 0 ELSE a*la/lb END)", "q_ratio": "sum(CASE WHEN la = 0 THEN 0 ELSE b*lb/la END)", "rank": "sum(abs(r - s))", "gap": "sum(abs(la - lb))",
}


def _scored(x: str, tests: str, models: str, combos: list[tuple[str, str]], keep: int) -> str:
    """WITH clauses up to {x}z: (test_id, pair, one column for each measure and preset)."""
    sums = sorted(frozenset().union(*(needed(n, p) for n, p in combos)) | {"i"})
    columns = ", ".join(f"{oracles.formula(n, p, keep)} AS {n}_{p}" for n, p in combos)
    return f"""
    {x}p AS MATERIALIZED ({tests}), {x}q AS MATERIALIZED ({models}), {x}pt AS ({oracles.totals(f'SELECT * FROM {x}p', 'test_id')}), {x}qt AS ({oracles.totals(f'SELECT * FROM {x}q', 'pair')}),
    {x}j AS (SELECT p.test_id, q.pair, p.prob AS a, p.logp AS la, p.rank AS r, q.prob AS b, q.logp AS lb, q.rank AS s FROM {x}p p JOIN {x}q q USING (gram)),
    {x}x AS (SELECT test_id, pair, {', '.join(f'{_TERMS[s]} AS {s}' for s in sums)} FROM {x}j GROUP BY 1, 2),
    {x}z AS MATERIALIZED (SELECT test_id, pair, {columns} FROM (SELECT pt.test_id, qt.pair, pt.n AS tn, pt.s AS ts, pt.k AS tk, pt.h AS th, qt.n AS mn, qt.s AS ms, qt.k AS mk, qt.h AS mh,
          {', '.join(f'coalesce(x.{c}, 0) AS {c}' for c in sums)} FROM {x}pt pt CROSS JOIN {x}qt qt LEFT JOIN {x}x x ON x.test_id = pt.test_id AND x.pair = qt.pair))"""


def answers(train: str, tests: str, names: tuple[str, ...] | list[str], presets: tuple[str, ...] = ("robust", "shared"), cfg: IdentifyConfig = CFG, words: bool = True, limits: dict[str, str] | None = None) -> str:
    """WITH clauses up to ``chosen`` (test_id, variant, measure, preset, cn, cwn, short, one, two: the best and the next score) and
    ``confusion`` (size, pair, variant, measure, preset, cn, cwn, short, n).

    train: a SELECT of (pair, e, hx), with pair ``variant|pair`` where models are trained several times; tests: one of (test_id,
    pair, e, size, hx). limits: name of a variant -> condition on z.pair and t.pair that candidates must meet."""
    combos = [(n, p) for n in names for p in presets]
    by = "PARTITION BY test_id, variant"
    best = lambda c, n, p: f"row_number() OVER ({by} ORDER BY {oracles.best_first(c, n, p)})"
    own = f"CASE WHEN isnan(w.{{c}}) THEN 0 ELSE coalesce(w.{{c}}, 0) END * {cfg.a}" if words else "0"
    variant = "CASE WHEN contains(z.pair, '|') THEN split_part(z.pair, '|', 1) ELSE '' END"
    one = " UNION ALL ".join(
        f"""SELECT test_id, variant, '{n}' AS measure, '{p}' AS preset, max(CASE WHEN pos = 1 THEN pair END) AS cn, max(CASE WHEN last = 1 THEN pair END) AS cwn, bool_or(pair = truth) AS short,
            max(CASE WHEN last = 1 THEN score END) AS one, max(CASE WHEN last = 2 THEN score END) AS two FROM (
            SELECT *, {best('score', n, p)} AS last FROM (SELECT c.test_id, c.variant, c.pair, c.truth, c.pos, c.{n}_{p} + {own.format(c=f'{n}_{p}')} AS score FROM (
                SELECT *, {best(f'{n}_{p}', n, p)} AS pos FROM (SELECT z.test_id, z.pair AS model, {f"'{name}'" if limits else variant} AS variant, split_part(z.pair, '|', -1) AS pair, z.{n}_{p}, t.pair AS truth FROM bz z JOIN tests t ON t.test_id = z.test_id WHERE {limit})) c
            {'LEFT JOIN wz w ON w.test_id = c.test_id AND w.pair = c.model' if words else ''} WHERE c.pos <= {cfg.t})) GROUP BY test_id, variant"""
        for n, p in combos for name, limit in (limits or {"": "true"}).items()
    )
    word = ", " + _scored("w", _pruned("(SELECT test_id, text FROM tests_read)", "test_id", "w", cfg), _pruned("(SELECT pair, text FROM train_read)", "pair", "w", cfg), combos, cfg.keep_w) if words else ""
    return f"""
    train AS MATERIALIZED ({train}), tests AS MATERIALIZED ({tests}), train_read AS ({decoded('train')}), tests_read AS ({decoded('tests')}),
    {_scored('b', _pruned('tests', 'test_id', 'c', cfg), _pruned('train', 'pair', 'c', cfg), combos, cfg.keep_c)}{word},
    chosen AS ({one}),
    confusion AS (SELECT t.size, t.pair, variant, measure, preset, cn, cwn, short, count(*) AS n FROM chosen c JOIN tests t ON t.test_id = c.test_id GROUP BY ALL)"""


def documents(where: str) -> str:
    return f"(SELECT doc_id, lang, text FROM documents WHERE {where})"


TRAIN = encoded(documents("doc_id % 5 <> 0"))
_TEST = encoded(documents("doc_id % 5 = 0"))


def tests_of(sizes: tuple[int, ...], source: str = _TEST) -> str:
    return fragments(f"({source})", sizes)


def standard(names: tuple[str, ...] | list[str], presets: tuple[str, ...], tail: str, sizes: tuple[int, ...] = splits.SIZES, words: bool = True) -> str:
    """A query over the confusions of all test fragments of the split."""
    return f"WITH {answers(TRAIN, tests_of(sizes), names, presets, words=words)} {tail}"


RIGHT = "round(100.0 * sum(CASE WHEN {c} = pair THEN n ELSE 0 END) / sum(n), 4)"
CN, CWN = RIGHT.format(c="cn"), RIGHT.format(c="cwn")
HIT = "round(100.0 * sum(CASE WHEN short THEN n ELSE 0 END) / sum(n), 4)"
N = "sum(n)::BIGINT"
PRECISION = f"SELECT preset, measure, size, {CN} AS cn, {CWN} AS cwn, {HIT} AS hit, {N} AS tests FROM confusion GROUP BY 1, 2, 3"
ERRORS = f"SELECT pair, answer, {N} AS errors FROM (SELECT pair, unnest([cn, cwn]) AS answer, n FROM confusion) WHERE answer IS DISTINCT FROM pair GROUP BY 1, 2"
ALL = list(MEASURES)
LANGUAGES = "SELECT lang || '::utf-8' AS pair, 'utf-8' AS e, hex(encode(text)) AS hx FROM documents"


def numbered(tests: str) -> str:
    """Tests (pair, e, size, hx) with a number each; texts without bytes have no answer and are left out."""
    return f"SELECT row_number() OVER () AS test_id, * FROM ({tests}) WHERE hx <> ''"


def variants(trains: dict[str, str]) -> str:
    """Training texts of several variants as one table; each value is a SELECT of (doc_id, lang, text)."""
    return " UNION ALL ".join(f"SELECT '{name}|' || pair AS pair, e, hx FROM ({encoded(f'({source})')})" for name, source in trains.items())


_WORDS = "len(list_filter(regexp_split_to_array(text, '[ \\t\\r\\n]+'), lambda w: w <> ''))"
SPLIT_TRAIN = "SELECT doc_id, lang, text FROM documents WHERE doc_id % 5 <> 0"


def limited(n_words: str, source: str = SPLIT_TRAIN) -> str:
    """Documents of each language while the words of those before are under a limit."""
    return f"SELECT doc_id, lang, text FROM (SELECT *, coalesce(sum({_WORDS}) OVER (PARTITION BY lang ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS upto FROM ({source})) WHERE upto < {n_words}"


def noisy(percent: int) -> str:
    """Training lines, of which a share moves to another language."""
    return f"""SELECT doc_id, CASE WHEN (doc_id * 31 + i * 17) % 100 < {percent} THEN list_filter(['de', 'en', 'es', 'fr'], lambda x: x <> lang)[(doc_id + i) % 3 + 1] ELSE lang END AS lang, text
    FROM (SELECT doc_id, lang, unnest(range(len(l))) AS i, unnest(l) AS text FROM (SELECT doc_id, lang, string_split(text, chr(10)) AS l FROM documents WHERE doc_id % 5 <> 0))"""


def word_pieces(sizes: tuple[int, ...] = (5, 10, 15)) -> str:
    """Test pieces of so many words."""
    listed = "(SELECT doc_id, lang, list_filter(regexp_split_to_array(text, '[ \\t\\r\\n]+'), lambda w: w <> '') AS w FROM documents WHERE doc_id % 5 = 0)"
    each = " UNION ALL ".join(f"SELECT pair, e, {n}::INTEGER AS size, hx FROM ({encoded(f'(SELECT doc_id, lang, unnest(list_transform(range(0, len(w) // {n}), lambda i: array_to_string(w[i * {n} + 1 : i * {n} + {n}], chr(32)))) AS text FROM {listed})')})" for n in sizes)
    return numbered(each)
