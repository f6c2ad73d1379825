"""The stages of the pipeline, one after another, against brute force on a small fixture."""

import itertools
import math
import random

import numpy as np
import pytest
import tiktoken

import corpus_pipeline
from gramscope.llm import bpe, common, repetition, secrets, simhash

from test_methods import frequent_bytes, longest_repeats, near, plain_candidates, plain_score, text

RNG = random.Random(77)
ITEM = text(24, RNG)
SENTENCE = text(9, RNG) + ".\n"


def fixture():
    base = [text(70, RNG) for _ in range(8)]
    rows = [(i, t) for i, t in enumerate(base)]
    rows += [(20, base[0]), (21, near(base[1], 0.02, RNG)), (22, base[0]), (22, base[0]), (23, text(70, RNG)), (23, text(70, RNG))]
    rows += [(30, SENTENCE * 9), (31, "of " * 40), (32, SENTENCE + text(30, RNG) + "\n" + SENTENCE)]
    rows += [(40, f"{text(20, RNG)} {ITEM.upper()} {text(20, RNG)}"), (41, f"{text(20, RNG)} {' '.join(ITEM.split()[:9])} {text(20, RNG)}")]
    rows += [(50, f"{text(30, RNG)} api_key=9dKx2LmQ0vTzR7yWb4NcHs8JfPa1 {text(9, RNG)} password: 'iLoveMyDog_2019' é"), (60, None), (61, ""), (None, text(40, RNG)), (None, None), (62, " \n "), (63, "!!! ...")]
    return [(i, t, "en", "s", len(t or "")) for i, t in rows]


ROWS = fixture()


def quality_rules(rows):
    out = []
    for r in rows:
        t = r[1] or ""
        n, covered, longest = longest_repeats(t, repetition.MIN_LENGTH)
        often = frequent_bytes(t, repetition.SHORT, repetition.NEAR, repetition.MIN_LENGTH)
        if covered / max(n, 1) <= repetition.MAX_COVERED and longest <= repetition.MAX_LONGEST and often / max(n, 1) <= repetition.MAX_FREQUENT:
            out.append(r)
    return out


def majority(hashes):
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def prints(t):
    """Both fingerprints by a vote of single bits; in any order of bits distances are the same."""
    h = [int(x) for x in common.token_hashes([t])[0]]
    if not h:
        return None
    pairs = {int(common.mix(np.array([(a * 3 + b) % 2**64], np.uint64))[0]) for a, b in zip(h, h[1:])}
    one = majority(set(h))
    return one, majority(pairs) if pairs else one


def near_duplicates(rows):
    docs = sorted({(r[0], prints(r[1])) for r in rows if r[0] is not None and r[1] is not None and prints(r[1])})
    group = {d: d for d in docs}
    for a, b in itertools.combinations(docs, 2):
        if (a[1][0] ^ b[1][0]).bit_count() <= simhash.RADIUS and (a[1][1] ^ b[1][1]).bit_count() <= simhash.CHECK_RADIUS or a[1] == b[1]:
            old, new = max(group[a], group[b]), min(group[a], group[b])
            group = {d: new if g == old else g for d, g in group.items()}
    out, seen = [], set()
    for r in rows:
        key = (r[0], prints(r[1])) if r[0] is not None and r[1] is not None else None
        if key not in group:
            out.append(r)
        elif group[key] == key and key not in seen:
            seen.add(key)
            out.append(r)
    return out


def decontamination(rows):
    item = common.tokens(ITEM)
    grams = {tuple(item[j : j + 5]) for j in range(len(item) - 4)}
    span, out = len(item) - 4, []
    for r in rows:
        t = common.tokens(r[1])
        best = max((len({tuple(t[j : j + 5]) for j in range(s, min(s + span, len(t) - 4))} & grams) for s in range(len(t) - 4)), default=0)
        if best < math.ceil(0.8 * len(grams) - 1e-9):
            out.append(r)
    return out


def secret_scan(rows):
    model, out = secrets.model(), []
    for r in rows:
        b, spans = plain_candidates(r[1] or "")
        for s, e in reversed(spans):
            p = 1 / (1 + math.exp(-(model.a * plain_score(model.network, b, s, e) + model.b)))
            if p >= model.thresholds[secrets.kind(b, s, e)]:
                b = b[:s] + secrets.MASK.encode() + b[e:]
        t = None if r[1] is None else b.decode()
        out.append((r[0], t, r[2], r[3], r[4] + len(t or "") - len(r[1] or "")))
    return out


def tokens(rows):
    reference = tiktoken.Encoding("own", pat_str=bpe.PATTERN, mergeable_ranks=bpe.load(), special_tokens={})
    return [(*r, None if r[1] is None else reference.encode_ordinary(r[1])) for r in rows]


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    folder = str(tmp_path_factory.mktemp("tables"))
    spark.createDataFrame(ROWS, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(1, ITEM), (2, None), (3, "")], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    return folder


def test_every_stage_and_the_whole(spark, tables):
    key = lambda r: (r[0] is None, r[0] or 0, r[1] is None, r[1] or "")
    rows, docs, counts = ROWS, spark.read.parquet(f"{tables}/documents.parquet"), []
    for (name, stage), brute in zip(corpus_pipeline.STAGES, (quality_rules, near_duplicates, decontamination, secret_scan, tokens)):
        docs = common.cut(stage(spark, docs, tables))
        rows = brute(rows)
        got = [tuple(r)[:5] + ((r["tokens"],) if name == "bpe" else ()) for r in docs.collect()]
        assert sorted(got, key=key) == sorted(rows, key=key), name
        counts.append(len(rows))
    assert counts[0] == len(ROWS) - 2 and counts[1] < counts[0] and counts[2] == counts[1] - 1 and counts[4] == counts[2]
    assert sum(r[1].count(secrets.MASK) for r in rows if r[1]) == 2
    whole = [(*tuple(r)[:5], r["tokens"]) for r in corpus_pipeline.run(spark, tables).collect()]
    assert sorted(whole, key=key) == sorted(rows, key=key)
