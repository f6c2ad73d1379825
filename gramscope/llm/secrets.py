"""Secret scans: a character convolutional network over every candidate and its surroundings.

Candidates are all runs of 12 or more letters, digits and ``_-+/.~`` with a letter or digit, with up to two ``=`` behind,
and what stands behind an assignment or a credential word, however short, with the signs that passwords have inside.
The network sees 24 bytes before, the candidate and 8 bytes after; a candidate of more than 44 bytes is seen through
overlapping windows, of which the highest score counts. It has byte embeddings with a mark for what is inside, one
convolution, a maximum over the candidate and one over its surroundings, and two dense layers, all in numpy.

It is trained here, on labelled findings made by a seeded generator (credentials of many formats in assignments and
in plain text; look-alikes such as hashes, identifiers, addresses, numbers and file names in the same settings).
Scores are calibrated on findings held out (Platt), and for each kind of candidate the threshold is the highest that
still finds ``recall`` of these; secrets that aren't even candidates count as missed. Training needs no corpus; its size is the parameter ``examples``.

The tests also have findings labelled by hand. Their texts aren't in the generator, but kinds of findings were added to it after a look
at what it missed and raised in that list, so the list is a development set and no independent measure.

Defined results: null and empty texts have no findings. Each row, repeated or not, gets its own findings; a null doc_id
stays null. Offsets count characters. Extra columns are ignored.
"""

from __future__ import annotations

import base64
import random
import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import chunks, id_and_text, read

BEFORE, INSIDE, AFTER = 24, 44, 8
WIDTH = BEFORE + INSIDE + AFTER
EXAMPLES, RECALL, SEED = 10_000, 0.98, 7
KINDS = ("digits", "hex", "upper", "mixed", "letters", "word", "short")
SHORTEST = 12
MASK = "[SECRET]"
SCHEMA = "doc_id long, start int, length int, kind string, probability double"
_IN = np.zeros(256, bool)
_IN[list(b"abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789_-+/.~")] = True
_ALNUM_BYTE = np.zeros(256, bool)
_ALNUM_BYTE[list(b"abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789")] = True
_ALNUM_BYTE[128:] = True
_LEAD = rb"""(?:=>|[=:]|(?i:password|passwd|passphrase|passcode|pwd|token|secret|key|pin|bearer|credentials?)(?:[ ]is)?[ ])[ \t]{0,3}["'`]?"""
_LED = re.compile(_LEAD + rb"\Z")
_SET = re.compile(
    _LEAD + rb"""(?!//)"""
    rb"""([A-Za-z0-9_\-+/.~!@#$%^*?\x80-\xff]+(?:&(?!\w+=)[A-Za-z0-9_\-+/.~!@#$%^*?\x80-\xff]+)*)"""
)


# --- candidates


def candidates(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the candidates in a byte array."""
    inside = np.zeros(len(data) + 2, bool)
    np.take(_IN, data, out=inside[1:-1])
    edge = np.flatnonzero(inside[1:] != inside[:-1])
    start, end = edge[::2], edge[1::2]
    long = end - start >= SHORTEST
    start, end = start[long], end[long]
    some = np.array([_ALNUM_BYTE[data[s:e]].any() for s, e in zip(start, end)], bool)
    start, end = start[some], end[some]
    for _ in range(2):
        pad = (end < len(data)) & (data[np.minimum(end, len(data) - 1)] == 61) if len(end) else np.zeros(0, bool)
        end = end + pad
    given = [span for m in _SET.finditer(data.tobytes()) if (span := _value(m))]
    if not given:
        return start, end
    # of candidates that overlap the one that begins first stays, and reaches as far as any of them
    start, end = np.concatenate([start, [a for a, _ in given]]), np.concatenate([end, [b for _, b in given]])
    order = np.lexsort((-end, start))
    start, end = start[order], np.maximum.accumulate(end[order])
    first = np.concatenate([[True], start[1:] >= end[:-1]])
    at = np.flatnonzero(first)
    return start[at], end[np.append(at[1:], len(end)) - 1]


def _value(m: re.Match) -> tuple[int, int] | None:
    """Where a value begins and ends, without the signs around it; None if it is nothing but signs."""
    body = m.group(1)
    a, b = m.start(1), m.end(1)
    lead = len(body) - len(body.lstrip(b"!@#$%^*?.,"))
    trail = len(body) - len(body.rstrip(b"!@#$%^*?.,"))
    if lead == len(body) or not any(_ALNUM_BYTE[c] for c in body):
        return None
    return a + lead, b - trail


def kind(data: bytes, start: int, end: int) -> int:
    """Place in KINDS of a candidate; without digits, a word if nothing before it makes it a value."""
    body = data[start:end].rstrip(b"=")
    if len(body) < SHORTEST:
        return 6
    if not any(48 <= c <= 57 for c in body):
        return 4 if _LED.search(data[max(0, start - BEFORE) : start]) else 5
    if not body.translate(None, b"0123456789_-+/.~"):
        return 0
    if not body.translate(None, b"0123456789abcdefABCDEF-"):
        return 1
    return 2 if body.isalnum() and body == body.upper() else 3


def windows(data: bytes, start: int, end: int) -> list[tuple[bytes, int]]:
    """What the network sees of a candidate: fixed-width bytes and how many of them are inside."""
    before = data[max(0, start - BEFORE) : start].rjust(BEFORE, b"\0")
    after = data[end : end + AFTER].ljust(AFTER, b"\0")
    out = []
    for s in range(start, max(start + 1, end - INSIDE // 2), INSIDE // 2) if end - start > INSIDE else [start]:
        body = data[s : min(end, s + INSIDE)]
        out.append((before + body + after + b"\0" * (INSIDE - len(body)), len(body)))
    return out


# --- network


class Network:
    """Embeddings, convolution, pooling inside and outside, two dense layers; trained by Adam."""

    EMBED, TAPS, FILTERS, HIDDEN = 8, 5, 24, 24

    def __init__(self, seed: int):
        rng = np.random.default_rng(seed)
        d = self.EMBED + 1
        self.p = {
            "e": rng.normal(0, 0.5, (128, self.EMBED)), "k": rng.normal(0, (2 / (d * self.TAPS)) ** 0.5, (self.TAPS * d, self.FILTERS)), "kb": np.zeros(self.FILTERS),
            "w": rng.normal(0, (1 / self.FILTERS) ** 0.5, (2 * self.FILTERS, self.HIDDEN)), "wb": np.zeros(self.HIDDEN), "o": rng.normal(0, 0.2, (self.HIDDEN, 1)), "ob": np.zeros(1),
        }
        self.p = {k: v.astype(np.float32) for k, v in self.p.items()}

    @staticmethod
    def inputs(seen: list[tuple[bytes, int]]) -> tuple[np.ndarray, np.ndarray]:
        x = np.minimum(np.frombuffer(b"".join(w for w, _ in seen), np.uint8).reshape(-1, WIDTH), 127).astype(np.int64)
        n = np.array([k for _, k in seen])[:, None]
        at = np.arange(WIDTH)[None, :]
        return x, ((at >= BEFORE) & (at < BEFORE + n)).astype(np.float32)

    def forward(self, x: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, tuple]:
        p = self.p
        emb = np.concatenate([p["e"][x], inside[:, :, None]], axis=2)
        n, t, d = emb.shape
        pad = np.pad(emb, ((0, 0), (self.TAPS // 2, self.TAPS // 2), (0, 0)))
        cols = np.lib.stride_tricks.sliding_window_view(pad, self.TAPS, axis=1).transpose(0, 1, 3, 2).reshape(n, t, self.TAPS * d)
        conv = np.maximum(cols @ p["k"] + p["kb"], 0)
        a = conv * inside[:, :, None]
        b = conv * (1 - inside[:, :, None])
        ia, ib = a.argmax(1), b.argmax(1)
        pool = np.concatenate([np.take_along_axis(a, ia[:, None], 1)[:, 0], np.take_along_axis(b, ib[:, None], 1)[:, 0]], axis=1)
        hid = np.maximum(pool @ p["w"] + p["wb"], 0)
        return (hid @ p["o"] + p["ob"])[:, 0], (x, cols, ia, ib, pool, hid)

    def gradients(self, score: np.ndarray, y: np.ndarray, kept: tuple) -> dict[str, np.ndarray]:
        p, (x, cols, ia, ib, pool, hid) = self.p, kept
        n, t, width = cols.shape
        out = ((1 / (1 + np.exp(-np.clip(score, -30, 30))) - y) / n).astype(np.float32)[:, None]
        g = {"o": hid.T @ out, "ob": out.sum(0)}
        dh = (out @ p["o"].T) * (hid > 0)
        g["w"], g["wb"] = pool.T @ dh, dh.sum(0)
        dp = (dh @ p["w"].T) * (pool > 0)
        dconv = np.zeros((n, t, self.FILTERS), np.float32)
        i, f = np.arange(n)[:, None], np.arange(self.FILTERS)[None, :]
        dconv[i, ia, f] += dp[:, : self.FILTERS]
        dconv[i, ib, f] += dp[:, self.FILTERS :]
        g["k"], g["kb"] = cols.reshape(-1, width).T @ dconv.reshape(-1, self.FILTERS), dconv.sum((0, 1))
        dcols = (dconv @ p["k"].T).reshape(n, t, self.TAPS, self.EMBED + 1)[..., : self.EMBED]
        demb = np.zeros((n, t + self.TAPS - 1, self.EMBED), np.float32)
        for j in range(self.TAPS):
            demb[:, j : j + t] += dcols[:, :, j]
        demb = demb[:, self.TAPS // 2 : self.TAPS // 2 + t]
        g["e"] = np.zeros_like(p["e"])
        np.add.at(g["e"], x.ravel(), demb.reshape(-1, self.EMBED))
        return g

    def train(self, x: np.ndarray, inside: np.ndarray, y: np.ndarray, epochs: int = 12, batch: int = 128, rate: float = 3e-3, seed: int = 0) -> None:
        rng = np.random.default_rng(seed)
        m = {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in self.p.items()}
        step = 0
        for _ in range(epochs):
            order = rng.permutation(len(y))
            for s in range(0, len(y), batch):
                at, step = order[s : s + batch], step + 1
                score, kept = self.forward(x[at], inside[at])
                for k, g in self.gradients(score, y[at], kept).items():
                    a, b = m[k]
                    a += 0.1 * (g - a)
                    b += 0.001 * (g * g - b)
                    self.p[k] -= (rate * (a / (1 - 0.9**step)) / (np.sqrt(b / (1 - 0.999**step)) + 1e-8)).astype(np.float32)

    def scores(self, seen: list[tuple[bytes, int]]) -> np.ndarray:
        out = [self.forward(*self.inputs(seen[s : s + 1024]))[0] for s in range(0, len(seen), 1024)]
        return np.concatenate(out).astype(np.float64) if out else np.zeros(0)


# --- labelled findings

_SYLLABLES = "the an er on en re ti ed or ou ha in sh le ion de la os ci que un ich sch ung ver ein st at es nd ble ly wh ea ént ñ é ü".split()
_ALNUM = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
_HEX = "0123456789abcdef"


def labelled(n: int, seed: int = SEED) -> list[tuple[bytes, int, int, int]]:
    """(text, start, end, label) of n findings, about as many secrets as look-alikes."""
    r = random.Random(seed)
    pick = lambda alphabet, k: "".join(r.choice(alphabet) for _ in range(k))
    word = lambda: pick(_SYLLABLES, r.randint(1, 4))
    plain = lambda: pick([x for x in _SYLLABLES if x.isascii()], r.randint(2, 3))
    spoken = lambda k: r.choice([str.lower, str.lower, str.capitalize, str.upper])("".join(pick(["b", "c", "ch", "d", "f", "g", "h", "k", "l", "ll", "m", "n", "nd", "nt", "p", "pf", "qu", "r", "rr", "s", "sch", "st", "t", "th", "tz", "v", "w", "z"], 1) + pick(["a", "e", "i", "o", "u", "ei", "ie", "io", "au", "en", "er"], 1) for _ in range(k))[:k])
    words = lambda k: " ".join(word() + r.choice(["", "", "", "", ",", ".", "!!", "###", "$$$"]) for _ in range(k))
    names = ["password", "passwd", "pwd", "token", "secret", "api_key", "apikey", "auth_token", "access_key", "client_secret", "private_key", "SECRET_KEY", "Password", "TOKEN", "bearer"]
    joins = ["=", " = ", ": ", ":", ' = "', '="', "='", ": '", ' => "']
    named = lambda v: (r.choice(names) + r.choice(joins), v)
    bare = lambda v: ("", v)
    said = lambda v: (r.choice(["my ", "the ", "", "new ", "your "]) + r.choice(names[:6] + ["root password", "access token", "pin", "login"]) + r.choice([" is ", " is: ", " was ", ": "]), v)
    things = "total count price size port width height population page year line score age user items room level index amount limit version time date number weight speed volume rank".split()
    secrets = [
        lambda: bare("AKIA" + pick(_UPPER + "0189", 16)), lambda: bare("ASIA" + pick(_UPPER, 16)), lambda: named(pick(_HEX, r.choice([16, 18, 20, 24, 32, 40, 64]))),
        lambda: named(pick(_HEX, r.choice([18, 40]))), lambda: named(pick(_ALNUM, r.randint(14, 44))), lambda: named(base64.b64encode(r.randbytes(r.randint(15, 60))).decode()),
        lambda: bare(r.choice(["ghp_", "gho_", "ghs_"]) + pick(_ALNUM, 36)), lambda: bare(r.choice(["sk_live_", "rk_live_", "sk-"]) + pick(_ALNUM, r.randint(24, 48))),
        lambda: bare("xoxb-" + pick("0123456789", 11) + "-" + pick(_ALNUM, 24)), lambda: bare("AIza" + pick(_ALNUM + "-_", 35)),
        lambda: bare("eyJ" + pick(_ALNUM, 20) + ".eyJ" + pick(_ALNUM, 40) + "." + pick(_ALNUM + "-_", 43)), lambda: ("-----BEGIN PRIVATE KEY-----\n", pick(_ALNUM + "+/", 64)),
        lambda: (r.choice(names) + r.choice(joins), word() + pick("0123456789", 4) + pick(_ALNUM, 8)),
        # no digits, digits alone, short ones, signs inside
        lambda: named(pick(_ALNUM[:52], r.randint(12, 40))), lambda: bare("AKIA" + pick(_UPPER[:26], 16)), lambda: named(plain() + plain() + plain() + plain()),
        lambda: named(pick("0123456789", r.randint(12, 20))), lambda: named(pick("0123456789", r.randint(12, 16))),
        lambda: named(pick(_ALNUM, r.randint(6, 11))), lambda: named(plain()[:7] + pick("0123456789", r.randint(1, 4))), lambda: named(pick("0123456789", r.randint(6, 11))),
        lambda: named(pick(_ALNUM, r.randint(3, 8)) + r.choice("!@#$%^*") + pick(_ALNUM, r.randint(3, 8))),
        # told in a sentence; prefixes of tokens with any body
        lambda: said(pick(_HEX, r.choice([16, 32, 40]))), lambda: said(pick(_ALNUM, r.randint(10, 30))), lambda: said(plain() + plain() + pick("0123456789", r.randint(2, 4))),
        lambda: bare(r.choice(["ghp_", "gho_", "ghs_", "ghu_", "glpat-", "npm_", "pypi-", "hf_", "sk-", "dop_v1_"]) + pick(r.choice([_HEX, _HEX + "ABCDEF", _ALNUM, _ALNUM[:52]]), r.randint(24, 40))),
    ]
    other = ["commit", "sha256", "etag", "md5", "revision", "checksum", "id", "order", "request", "build", "digest"]
    harmless = [
        lambda: bare(pick("0123456789", r.randint(12, 20))), lambda: bare(pick("123456789", 1) + ".".join(pick("0123456789", 3) for _ in range(4))), lambda: ("+1 ", pick("0123456789", 3) + "-555-" + pick("0123456789", 4) + pick("0123456789", 3)),
        lambda: (word() + "." + pick("0123456789", 2) + "@", "mail" + pick("0123456789", 1) + ".example.com"), lambda: (word() + "@", word() + pick("0123456789", 2) + ".example.net"),
        lambda: ("http://", word() + ".example.org/" + word() + "/" + pick("0123456789", 4)), lambda: ("https://", "www." + word() + pick("0123456789", 1) + ".com/" + word()),
        lambda: bare("-".join(pick(_HEX, k) for k in (8, 4, 4, 4, 12))), lambda: (r.choice(other) + r.choice([" ", ": ", "="]), pick(_HEX, r.choice([32, 40, 64]))), lambda: (r.choice(other) + r.choice([" ", ": ", "="]), pick(_HEX, r.choice([12, 16, 18, 20]))),
        lambda: bare(word() + word() + word() + pick("0123456789", r.randint(1, 4))), lambda: bare(word() + "_" + word() + "_" + pick("0123456789", 3) + ".txt"), lambda: bare("20" + pick("0123456789", 2) + "-0" + pick("123456789", 1) + "-1" + pick("0123456789", 1) + "T10-20-30"),
        lambda: bare("v" + pick("0123456789", 1) + "." + pick("0123456789", 2) + ".0-" + r.choice(["alpha", "release", "snapshot"])), lambda: bare((word() + word() + word()).upper() + pick("0123456789", 2)), lambda: bare("ISBN-978-" + pick("0123456789", 10)),
        # long words of prose, of any language, and numbers in it
        *[lambda: bare(spoken(r.randint(12, 26)))] * 4, *[lambda: (word() + r.choice([", ", ". ", " ", "\n", " | ", ": "]), spoken(r.randint(12, 20)))] * 2, lambda: (2 * ((w := spoken(r.randint(12, 16))) + " "), w),
        lambda: bare(plain() + plain() + plain() + plain()), lambda: bare((word() + word() + word() + word()).capitalize()), *[lambda: bare(pick("0123456789", r.randint(12, 20)))] * 2, lambda: bare(word() + "-" + word() + "-" + word() + "/" + word()), lambda: ("/", "usr/share/" + plain() + "/" + plain()), lambda: bare((plain() + plain() + plain() + plain()).upper()),
        lambda: (r.choice(other) + r.choice([" ", ": ", "="]), pick("0123456789", r.randint(4, 20))), lambda: (word() + r.choice(joins), pick("0123456789", r.randint(1, 8))), lambda: (word() + r.choice([": ", ":", "="]), word()), lambda: (word() + ": ", word()), lambda: (pick("12", 1) + pick("0123", 1) + ":", pick("012345", 1) + pick("0123456789", 1)),
        lambda: (r.choice(names) + " ", word()), lambda: (r.choice(names) + r.choice([" is ", " "]), r.choice(["required", "not", "the", "in", "of", "and", "expired", "invalid"])), lambda: (r.choice(names) + r.choice(joins[:4]), r.choice(["null", "None", "true", "false", "string", "required", "getpass.getpass", "os.environ.get"])),
        lambda: (r.choice(things) + r.choice(joins[:4]), pick("0123456789", r.randint(2, 8))), lambda: (r.choice(things) + r.choice(joins[:4]), pick("0123456789", r.randint(2, 8))), lambda: (r.choice(["value", "key", "name", "note"]) + ": ", r.choice(["value", "name", "pairs", "text", "number"]) + r.choice(["", "s"])),
        lambda: (r.choice(["http:", "https:"]), "//" + r.choice(["www.", "", "docs."]) + plain() + r.choice([".org/", ".com/", ".net/"]) + "/".join(plain() + r.choice(["-", "", "_"]) + plain() for _ in range(r.randint(1, 4)))), lambda: (r.choice(["https://", "http://"]), plain() + ".org/" + plain() + "/20" + pick("0123456789", 2) + "/" + plain() + "-" + plain() + "-" + plain()),
        lambda: (r.choice(other) + r.choice([" id: ", " ", ": ", "="]), "-".join(pick(_HEX, k) for k in (8, 4, 4, 4, 12))), lambda: (r.choice(["", "see ", "file "]), "_".join([plain(), "20" + pick("0123456789", 2), plain(), r.choice(["final", "draft", "v" + pick("0123456789", 1)])]) + r.choice([".pdf", ".csv", ".docx", ".json"])),
        lambda: (r.choice(names[:6]) + r.choice([" ", "? ", "): ", " of the "]), r.choice(["below", "above", "again", "here", "return", "reset", "for", "field", "must", "will", "has", "was", "can"])), lambda: (r.choice(things) + r.choice(joins[:4]), pick("123456789", 1) + pick("0123456789", r.randint(3, 7))),
        lambda: (r.choice(names) + r.choice(joins[:2]), plain() + "." + plain() + r.choice(["()", "(", "[0]", ""])), lambda: (r.choice(names) + r.choice(joins[:2]), "self." + plain() + plain()), lambda: (r.choice(things) + r.choice([" is ", ": "]), plain()),
        lambda: (r.choice(names) + r.choice([" ", " is the ", " of "]), word() + word() + word() + word() + pick("0123456789", 1)), lambda: ("/", "usr/local/" + word() + pick("0123456789", 1) + "/" + word()),
    ]
    out: list[tuple[bytes, int, int, int]] = []
    while len(out) < n:
        label = len(out) % 2
        lead, value = r.choice(secrets if label else harmless)()
        head = words(r.randint(0, 8))
        before = (head + r.choice([" ", " ", "\n", " (", ""]) if head else "") + lead
        if before and not lead and not before[-1] in " \n(":
            before += " "
        quote = {'"': '"', "'": "'"}.get(before[-1:], "")
        text = (before + value + quote + r.choice([" ", " ", ", ", ".\n", "\n", "### ", "&&& ", ""]) + words(r.randint(0, 4))).encode()
        s, e = candidates(np.frombuffer(text, np.uint8))
        at = len(before.encode())
        hit = np.flatnonzero((s <= at + len(value.encode()) // 2) & (e > at + len(value.encode()) // 2))
        if len(hit):
            out.append((text, int(s[hit[0]]), int(e[hit[0]]), label))
        elif label:  # no candidate: a miss
            out.append((text, at, at, label))
    return out


class Model:
    """Network, calibration and one threshold for each kind of candidate."""

    def __init__(self, examples: int = EXAMPLES, recall: float = RECALL, seed: int = SEED):
        found = labelled(examples, seed)
        fit, held = found[: examples * 3 // 4], found[examples * 3 // 4 :]
        self.network = Network(seed)
        seen = [(w, y) for t, s, e, y in fit if e > s for w in windows(t, s, e)]
        x, inside = Network.inputs([w for w, _ in seen])
        self.network.train(x, inside, np.array([y for _, y in seen], np.float32))
        raw, y = self._raw([(t, s, e) for t, s, e, _ in held]), np.array([y for *_, y in held], float)
        seen_at_all = np.array([e > s for _, s, e, _ in held])
        self.a, self.b = _platt(raw[seen_at_all], y[seen_at_all])
        p, kinds = np.where(seen_at_all, self._calibrated(raw), 0.0), np.array([kind(t, s, e) for t, s, e, _ in held])
        self.thresholds = np.full(len(KINDS), 2.0)
        for k in range(len(KINDS)):
            mine = np.sort(p[(kinds == k) & (y == 1)])
            if len(mine) and mine[-1] > 0:  # what is missed has 0, but not all may be reported
                self.thresholds[k] = max(mine[int(np.floor((1 - recall) * len(mine)))], mine[mine > 0][0])
        self.held = p, y, kinds

    def _raw(self, at: list[tuple[bytes, int, int]]) -> np.ndarray:
        seen = [windows(*x) for x in at]
        flat = self.network.scores([w for ws in seen for w in ws])
        ends = np.cumsum([0, *map(len, seen)])
        return np.maximum.reduceat(flat, ends[:-1]) if len(seen) else flat

    def _calibrated(self, raw: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.a * raw + self.b, -500, 500)))

    def scan(self, text: str | None) -> list[tuple[int, int, int, float]]:
        """(start, end, kind, probability), in bytes, of the secrets in a text."""
        return self.scan_all([text])[0]

    def scan_all(self, texts: list[str | None]) -> list[list[tuple[int, int, int, float]]]:
        out: list[list[tuple[int, int, int, float]]] = [[] for _ in texts]
        raw = [t.encode("utf-8", "surrogatepass") if t else b"" for t in texts]
        joined = b"\n".join(raw)
        offset = np.cumsum([0, *(len(r) + 1 for r in raw)])
        start, end = candidates(np.frombuffer(joined, np.uint8))
        if not len(start):
            return out
        row = np.searchsorted(offset, start, side="right") - 1
        at = [(raw[i], s - offset[i], e - offset[i]) for i, s, e in zip(row, start, end)]
        p, kinds = self._calibrated(self._raw(at)), [kind(t, s, e) for t, s, e in at]
        for i, (_, s, e), k, q in zip(row, at, kinds, p):
            if q >= self.thresholds[k]:
                out[i].append((int(s), int(e), k, float(q)))
        return out


def _platt(raw: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and offset that fit sigmoid(a * raw + b) to y, with the targets drawn in a little."""
    pos, neg = y.sum(), len(y) - y.sum()
    target = np.where(y > 0, (pos + 1) / (pos + 2), 1 / (neg + 2))
    a, b = 1.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * raw + b, -30, 30)))
        w = np.maximum(p * (1 - p), 1e-9)
        g = np.array([((p - target) * raw).sum() + 1e-3 * (a - 1), (p - target).sum()])
        h = np.array([[(w * raw * raw).sum() + 1e-3, (w * raw).sum()], [(w * raw).sum(), w.sum() + 1e-9]])
        step = np.linalg.solve(h, g)
        a, b = a - np.clip(step[0], -1, 1), b - np.clip(step[1], -1, 1)
    return float(a), float(b)


@lru_cache(2)
def model(examples: int = EXAMPLES, recall: float = RECALL, seed: int = SEED) -> Model:
    """The trained model of this process."""
    return Model(examples, recall, seed)


def secrets(docs: DataFrame, trained: Model | None = None) -> DataFrame:
    """(doc_id, start, length, kind, probability) of every secret found."""
    docs = id_and_text(docs)
    shared = docs.sparkSession.sparkContext.broadcast(trained or model())

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = shared.value
        for batch in batches:
            texts, ids = batch.column(1).to_pylist(), batch.column(0).to_pylist()
            rows = []
            for part in chunks(texts, [len(t or "") for t in texts]):
                for i, found in enumerate(scanner.scan_all(texts[part]), part.start):
                    data = texts[i].encode("utf-8", "surrogatepass") if found else b""
                    rows += [(ids[i], len(data[:s].decode("utf-8", "replace")), e - s, KINDS[k], round(q, 6)) for s, e, k, q in found]
            cols = list(zip(*rows)) or [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.float64()))], ["doc_id", "start", "length", "kind", "probability"])

    return docs.mapInArrow(kernel, SCHEMA)


def redacted(docs: DataFrame, text_col: str = "text", trained: Model | None = None, mask: str = MASK) -> DataFrame:
    """docs with every secret in the text replaced by a mask; n_chars, if there is such a column, follows."""
    shared = docs.sparkSession.sparkContext.broadcast(trained or model())

    def clean(texts: pa.Array) -> pa.Array:
        rows = texts.to_pylist()
        for part in chunks(rows, [len(t or "") for t in rows]):
            for i, found in enumerate(shared.value.scan_all(rows[part]), part.start):
                if found:
                    data = rows[i].encode("utf-8", "surrogatepass")
                    for s, e, *_ in reversed(found):
                        data = data[:s] + mask.encode() + data[e:]
                    rows[i] = data.decode("utf-8", "surrogatepass")
        return pa.array(rows, pa.string())

    new = F.arrow_udf(clean, "string")(F.col(text_col).cast("string"))
    if "n_chars" not in docs.columns:
        return docs.withColumn(text_col, new)
    both = docs.select(F.struct("*").alias("row"), new.alias("new"))
    longer = F.coalesce(F.length("new") - F.length(F.col(f"row.`{text_col}`").cast("string")), F.lit(0))
    changed = {text_col: F.col("new"), "n_chars": (F.col("row.n_chars") + longer).cast(docs.schema["n_chars"].dataType)}
    return both.select(*[changed.get(c, F.col(f"row.`{c}`")).alias(c) for c in docs.columns])


def op3_secret_scan(spark, sf_dir: str) -> DataFrame:
    return secrets(read(spark, sf_dir, "documents"))
