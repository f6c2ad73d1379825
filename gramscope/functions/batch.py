"""Answers for all fragments of many texts at once.

What :class:`kernel.Scorer` does for one text, with the same results, for the pieces of each size of a chunk of texts. The runs of
``max_n`` bytes at all positions are sorted by fragment; grams of every order are prefixes of them, so one sort counts all orders. The
grams of the models form a trie, and a run adds the sum of the rows on its path, weighted by its count; where a gram has several
continuations the difference of the weights is added. Grams that are cut have the weight 0. Sums that aren't products of a weight and a
row, over gaps between ranks or logarithms, are taken gram by gram, those of logarithms only where the model's is the larger.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.measures import TIE_DECIMALS, best_is_max, needed, value
from ..sources.encodings import encode_bytes
from .encoded import pairs_of

CHUNK = 1 << 17
TILE = 1 << 11
CAP = 256
MEMO = 1 << 19
#: sum -> weight of a gram of the test, matrix of the models
PARTS = {"i": ("one", "has"), "lp": ("lp", "has"), "lq": ("one", "lq"), "p": ("p", "has"), "q": ("one", "q"), "p_lq": ("p", "lq"), "q_lp": ("lp", "q"), "p_lp": ("p_lp", "has"), "q_lq": ("one", "q_lq"), "p_ratio": ("p_lp", "inverse"), "q_ratio": ("over", "q_lq")}
BENT = {"rank", "gap"}
_BLANK = np.zeros(256, bool)
_BLANK[[9, 10, 13, 32]] = True


def fits(scorer, names: list[str], presets: tuple[str, ...]) -> bool:
    """Whether the scorer's settings are those this module is made for."""
    cfg = scorer.cfg
    sums = frozenset().union(*(needed(n, p) for n in names for p in presets))
    return cfg.unit == "byte" and cfg.max_n <= 4 and cfg.max_w <= 3 and cfg.prob_base == "retained" and cfg.word_reading == "utf-8" and sums <= PARTS.keys() | BENT and len(scorer.keys) > 0


class _Rows:
    """Rows of a kind of models for the sums that are read, with their sums along the paths of a trie."""

    def __init__(self, table, names: frozenset[str], parent: np.ndarray, row: np.ndarray, floor: float, mce: bool):
        f = math.log(floor)
        with np.errstate(divide="ignore"):
            of = {"has": table.has, "q": table.q, "lq": table.lq, "q_lq": table.q * table.lq, "inverse": np.where((table.has > 0) & (table.lq != 0), 1 / table.lq, 0.0), "above": table.lq - f * table.has}
        self.names, self.floor, self.m = names, f, table.q.shape[1]
        plain = names - BENT | ({"lp", "lq"} if "gap" in names else set())
        self.blocks = [("lp_f", None, "q"), ("p", None, "above")] if mce else sorted((PARTS[n][0], n, PARTS[n][1]) for n in plain)
        bases, m = list(dict.fromkeys(b for *_, b in self.blocks)), self.m
        flat = np.concatenate([np.zeros((len(table.q), 0)), *(of[b] for b in bases)], 1)
        self.sums = np.zeros((len(parent) + 1, flat.shape[1]))
        for node in range(len(parent)):
            if parent[node] >= 0:
                self.sums[node] = self.sums[parent[node]]
            if row[node] >= 0:
                self.sums[node] += flat[row[node]]
        self.kinds, self.width = list(dict.fromkeys(k for k, *_ in self.blocks)), len(self.blocks) * m
        self.cols = {k: np.concatenate([np.arange(i * m, (i + 1) * m) for i, (kind, *_) in enumerate(self.blocks) if kind == k]) for k in self.kinds}
        self.base = {k: np.concatenate([np.arange(bases.index(b) * m, (bases.index(b) + 1) * m) for kind, _, b in self.blocks if kind == k]) for k in self.kinds}
        self.parts = {k: np.ascontiguousarray(self.sums[:, c]) for k, c in self.base.items()}
        self.row = np.append(row, -1)
        self.rank = (table.rank * table.has).astype(np.float32 if table.rank.max(initial=0) < 1 << 12 else float)
        self.lq = np.where(table.has > 0, table.lq, -np.inf)
        self.most = self.lq.max(1, initial=-np.inf)

    def weights(self, c: np.ndarray, ln: np.ndarray, total: np.ndarray, kept: np.ndarray | None) -> dict[str, np.ndarray]:
        """By kind; ln: logarithms of the counts."""
        lp = ln - np.log(total)
        with np.errstate(divide="ignore"):
            of = {"p": lambda: c / total, "lp": lambda: lp, "lp_f": lambda: lp - self.floor, "one": lambda: np.ones(len(c)), "p_lp": lambda: c / total * lp, "over": lambda: np.where(lp != 0, 1 / lp, 0.0)}
            out = {k: of[k]() for k in self.kinds}
        return out if kept is None else {k: w * kept for k, w in out.items()}

    def add(self, into: np.ndarray, frag: np.ndarray, node: np.ndarray, w: dict[str, np.ndarray]) -> None:
        """Rows of nodes times weights, summed by fragment; fragments ascend."""
        if not len(frag):
            return
        for a in range(0, len(frag), TILE):
            f, x = frag[a : a + TILE], node[a : a + TILE]
            start = np.flatnonzero(np.concatenate([[True], f[1:] != f[:-1]]))
            at = f[start]
            for k in w:
                part = self.parts[k].take(x, 0)
                part *= w[k][a : a + TILE, None]
                first = self.cols[k][0]
                into[at, first : first + part.shape[1]] += np.add.reduceat(part, start, 0)

    def spread(self, base: np.ndarray, w: dict[str, np.ndarray]) -> np.ndarray:
        """Sums of rows without weights, by fragment, times a weight of the fragment for each kind."""
        out = np.empty((len(base), self.width))
        for k, x in w.items():
            np.multiply(base[:, self.base[k]], x[:, None], out=out[:, self.cols[k][0] : self.cols[k][-1] + 1])
        return out

    def bend(self, into: dict[str, np.ndarray], frag: np.ndarray, row: np.ndarray, lp: np.ndarray, rank: np.ndarray) -> None:
        """Adds the gaps between ranks, and what the logarithm of a model is above that of the test, by fragment; fragments ascend."""
        for name in self.names & BENT:
            at = slice(None) if name == "rank" else np.flatnonzero(self.most[row] > lp)
            f_, x_, y_ = frag[at], row[at], rank.astype(self.rank.dtype) if name == "rank" else lp[at]
            for a in range(0, len(f_), TILE):
                f, y = f_[a : a + TILE], y_[a : a + TILE, None]
                start = np.flatnonzero(np.concatenate([[True], f[1:] != f[:-1]]))
                part = (self.rank if name == "rank" else self.lq).take(x_[a : a + TILE], 0)
                if name == "rank":
                    has = part > 0
                    part -= y
                    np.abs(part, out=part)
                    part *= has
                else:
                    part -= y
                    np.maximum(part, 0.0, out=part)
                into[name][f[start]] += np.add.reduceat(part, start, 0)

    def read(self, got: np.ndarray, bent: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
        out = {n: got[:, i * self.m : (i + 1) * self.m] for i, (_, n, _) in enumerate(self.blocks)} | bent
        return out | {"gap": out["lp"] - out["lq"] + 2 * bent["gap"]} if "gap" in bent else out


def _ranked(levels: list[tuple[np.ndarray, np.ndarray, np.ndarray]], count: int) -> list[np.ndarray]:
    """Ranks from 1 within fragments of the grams of each order by count, ties by order and place; levels: (fragment, count, whether
    it is a gram), fragments ascend."""
    often = [np.flatnonzero(r & (c > 1)) for _, c, r in levels]
    frag, c = (np.concatenate([x[i][at] for x, at in zip(levels, often)]).astype(np.int64) for i in (0, 1))
    n, most = len(frag), int(c.max(initial=1))
    place, wide = max(n.bit_length(), 1), most.bit_length()
    if place + wide + count.bit_length() < 63:
        key = (frag << wide | most - c) << place | np.arange(n)
        key.sort()
        order = key & (1 << place) - 1
    else:
        order = np.lexsort([-c, frag])
    before = np.bincount(frag, minlength=count)
    rank = np.empty(n, np.int64)
    rank[order] = np.arange(1, n + 1) - np.repeat(np.cumsum(before) - before, before)
    out = []
    for (f, c, r), at, some in zip(levels, often, np.split(rank, np.cumsum([len(a) for a in often])[:-1])):
        once = r & (c == 1)
        run = np.cumsum(once)
        mine = np.bincount(f[once], minlength=count)
        got = run + (before - (np.cumsum(mine) - mine))[f]
        got[at] = some
        before = before + mine
        out.append(got)
    return out


class Batch:
    """Texts against the models of a scorer."""

    def __init__(self, scorer, names: list[str], presets: tuple[str, ...]):
        self.s, self.cfg, self.names, self.presets = scorer, scorer.cfg, names, presets
        self.mce = names == ["mce"] and tuple(presets) == ("robust",)
        wanted = frozenset().union(*(needed(n, p) for n in names for p in presets))
        self.wanted, n = wanted, self.cfg.max_n
        self.log = np.log(np.maximum(np.arange(1 << 16), 1))
        used = sorted({b for k in scorer.keys.tolist() for b in (k & (1 << 56) - 1).to_bytes(7, "big")[7 - (k >> 56) :]})
        self.letter = np.zeros(512, np.int64)
        self.letter[np.array(used, int) + 1] = np.arange(1, len(used) + 1)
        self.letters = len(used) + 1
        tree, parent, row = {b"": 0}, [-1], [-1]
        for at, k in enumerate(scorer.keys.tolist()):
            gram = (k & (1 << 56) - 1).to_bytes(7, "big")[7 - (k >> 56) :]
            for i in range(1, len(gram) + 1):
                if gram[:i] not in tree:
                    tree[gram[:i]] = len(parent)
                    parent.append(tree[gram[: i - 1]])
                    row.append(-1)
            row[tree[gram]] = at
        self.dead = len(parent)
        self.next = np.full((self.dead + 1) * self.letters, self.dead, np.int32)
        for gram, node in tree.items():
            if gram:
                self.next[tree[gram[:-1]] * self.letters + self.letter[gram[-1] + 1]] = node
        self.byte = _Rows(scorer.byte, wanted, np.array(parent), np.array(row), self.cfg.floor, self.mce)
        self.n = n
        self.word = None
        if scorer.word is not None:
            self._words(wanted)
        self.ids: dict[bytes, int] = {}
        self.spelled: list[str] = []

    def _words(self, wanted: frozenset[str]) -> None:
        tree, parent, row = {(): 0}, [-1], [-1]
        vocabulary: dict[str, int] = {}
        for gram, at in self.s.number.items():
            w = tuple(vocabulary.setdefault(x, len(vocabulary)) for x in gram.split(" "))
            for i in range(1, len(w) + 1):
                if w[:i] not in tree:
                    tree[w[:i]] = len(parent)
                    parent.append(-1)  # each gram by itself
                    row.append(-1)
            row[tree[w]] = at
        self.vocabulary = vocabulary
        self.word = _Rows(self.s.word, wanted, np.array(parent), np.array(row), self.cfg.floor, self.mce)
        v = len(vocabulary)
        self.one = np.zeros(v + 1, np.int64)
        pairs = {1: {}, 2: {}, 3: {}}
        for w, node in tree.items():
            if len(w) == 1:
                self.one[w[0]] = node
            elif w:
                pairs[len(w)][tree[w[:-1]] * (v + 1) + w[-1]] = node
        self.longer = {}
        for n in (2, 3):
            keys = np.array(sorted(pairs[n]), np.int64)
            self.longer[n] = keys, np.array([pairs[n][k] for k in keys.tolist()], np.int64)

    def _follow(self, n: int, node: np.ndarray, word: np.ndarray) -> np.ndarray:
        """The nodes after one more word; 0 for none."""
        keys, nodes = self.longer[n]
        if not len(keys):
            return np.zeros(len(node), np.int64)
        key = node * (len(self.vocabulary) + 1) + word
        at = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
        return np.where((node > 0) & (word < len(self.vocabulary)) & (keys[at] == key), nodes[at], 0)

    # --- bytes

    def _paths(self, letter: np.ndarray, count: int) -> list[np.ndarray]:
        """The last nodes on the paths from each position after 1 to n bytes; letters of the texts with zeros between them."""
        node, out = np.zeros(count, np.int32), []
        for i in range(self.n):
            node = self.next[node * np.int64(self.letters) + letter[i : i + count]]
            out.append(np.where(node == self.dead, out[-1] if out else 0, node))
        return out

    def _block_sums(self, deep: np.ndarray, start: np.ndarray) -> np.ndarray:
        """Rows on the paths from all positions, summed by block."""
        out = np.zeros((len(start), self.byte.sums.shape[1]))
        block = np.zeros(len(deep), np.int64)
        block[start[1:]] = 1
        block = np.cumsum(block)
        for a in range(0, len(deep), TILE):
            b = block[a : a + TILE]
            first = np.flatnonzero(np.concatenate([[True], b[1:] != b[:-1]]))
            out[b[first]] += np.add.reduceat(self.byte.sums.take(deep[a : a + TILE], 0), first, 0)
        return out

    def _levels(self, key: np.ndarray) -> tuple[list, list[np.ndarray]]:
        """By order: the grams of the runs (fragment, bytes) as [key, count, last symbol, fragment, where those of the next order begin],
        and their nodes."""
        n = self.n
        key.sort()
        start = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        levels, group, key = [], None, key[start]
        for order in range(n, 0, -1):
            if order < n:
                k = key >> 9
                group = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]]))
                key, start = k[group], start[group]
            c = np.diff(start, append=int(self._positions))
            levels.append([key, c, key & 511, key >> (9 * order), group])
        levels = levels[::-1]  # order 1 first; the group of a level are the starts of its items among those of the next
        nodes: list[np.ndarray] = []
        for order, (key, _, symbol, *_) in enumerate(levels, 1):
            above = 0 if order == 1 else np.repeat(nodes[-1], np.diff(levels[order - 2][4], append=len(key))) * np.int64(self.letters)
            nodes.append(self.next[above + self.letter[symbol]])
        return levels, nodes

    def _ln(self, c: np.ndarray) -> np.ndarray:
        return self.log[c] if not len(c) or c.max() < len(self.log) else np.log(c)

    def _byte_sums(self, key: np.ndarray, length: np.ndarray, got: np.ndarray) -> tuple[np.ndarray, dict[str, np.ndarray]]:
        """Sums and totals of fragments for the default measure; length: bytes of each fragment; got: rows summed over positions, to
        which only what repeats or is cut is added."""
        n, keep, count = self.n, self.cfg.keep_c, len(length)
        levels, nodes = self._levels(key)
        real = [symbol > 0 for _, _, symbol, *_ in levels]
        total = sum(np.maximum(length - i, 0) for i in range(n)).astype(float)
        kept = real
        if (n * length - n * (n - 1) // 2).max() > keep:
            distinct = sum(np.bincount(frag[r], minlength=count) for (_, _, _, frag, _), r in zip(levels, real))
            if (distinct > keep).any():
                kept, total = self._cut(levels, real, distinct, total)
        below, cut = None, kept is not real
        once = -np.log(total) - self.byte.floor  # the weight lp_f of a gram that occurs once
        got[:, : self.byte.m] *= once[:, None]
        got[:, self.byte.m :] /= total[:, None]
        for order in range(n, 0, -1):
            key, c, symbol, frag, group = levels[order - 1]
            t, ln, x, k = total[frag], self._ln(c), once[frag], kept[order - 1]
            more = ln + x - c * x
            more[c == 1] = 0.0
            w = {"lp_f": more} if not cut else {"lp_f": np.where(k, more, -c * x), "p": np.where(k, 0.0, -c / t)}
            live = nodes[order - 1] != self.dead
            w = {name: v * live for name, v in w.items()}
            self._add(got, frag, nodes[order - 1], w, below, group)
            below = w
        return got, {"s": np.ones(count)[:, None]}

    def _add(self, got: np.ndarray, frag: np.ndarray, node: np.ndarray, w: dict[str, np.ndarray], below: dict | None, group: np.ndarray | None) -> None:
        """Adds the grams of an order, less what those of the next order, on the same paths, have added; those outside the trie have no weight."""
        rest = w if below is None else {k: w[k] - np.add.reduceat(below[k], group) for k in w}
        use = {k: np.abs(x) > 1e-15 for k, x in rest.items()}
        use = {k: x for k, x in use.items() if x.any()}
        for kinds in [[k] for k in use] if self.mce else [list(use)] if use else []:
            at = np.flatnonzero(np.logical_or.reduce([use[k] for k in kinds]))
            self.byte.add(got, frag[at], node[at], {k: rest[k][at] for k in kinds})

    def _all_byte_sums(self, key: np.ndarray, length: np.ndarray, base: np.ndarray | None) -> tuple[np.ndarray, dict, dict]:
        """Sums, totals and bent sums of fragments for any measures; base: rows summed over positions if there are, which are taken
        where less repeats or is cut than is kept."""
        n, keep, count, rows = self.n, self.cfg.keep_c, len(length), self.byte
        levels, nodes = self._levels(key)
        real = [symbol > 0 for _, _, symbol, *_ in levels]
        ranks = _ranked([(frag, c, r) for (_, c, _, frag, _), r in zip(levels, real)], count)
        kept = [r & (x <= keep) for r, x in zip(real, ranks)]
        lives = [np.flatnonzero(node != self.dead) for node in nodes]
        counts = [(frag[k], c[k]) for (_, c, _, frag, _), k in zip(levels, kept)]
        total, totals = self._totals(counts, count)
        bent = {name: np.zeros((count, rows.m)) for name in rows.names & BENT}
        linear = base is not None and sum(int((~k[live] | (c[live] > 1)).sum()) for (_, c, *_), k, live in zip(levels, kept, lives)) < sum(int(k[live].sum()) for k, live in zip(kept, lives))
        once = rows.weights(np.ones(count), np.zeros(count), total, None)
        got = rows.spread(base, once) if linear else np.zeros((count, rows.width))
        below = None
        for order in range(n, 0, -1):
            key, c_, _, frag, group = levels[order - 1]
            live, node = lives[order - 1], nodes[order - 1]
            k, c, f = kept[order - 1][live], c_[live], frag[live]
            ln, t = self._ln(c), total[f]
            w = {}
            for name, x in rows.weights(c, ln, t, k).items():
                w[name] = np.zeros(len(key))
                w[name][live] = x - c * once[name][f] if linear else x
            self._add(got, frag, node, w, below, group)
            below = w
            row = rows.row[node[live]]
            at = np.flatnonzero((row >= 0) & k)
            rows.bend(bent, f[at], row[at], ln[at] - np.log(t[at]), ranks[order - 1][live[at]])
        return got, totals, bent

    def _totals(self, counts: list[tuple[np.ndarray, np.ndarray]], count: int) -> tuple[np.ndarray, dict[str, np.ndarray]]:
        """The sum of the counts of the grams kept, and the totals of the fragments; counts: (fragment, count) by order."""
        n, total, k, h = (np.zeros(count) for _ in range(4))
        for f, c in counts:
            n += np.bincount(f, minlength=count)
            total += np.bincount(f, c, minlength=count)
            at = np.flatnonzero(c > 1)
            f, c = f[at], c[at]
            ln = self._ln(c)
            k += np.bincount(f, ln, minlength=count)
            h += np.bincount(f, c * ln, minlength=count)
        some = np.maximum(total, 1)
        totals = {"n": n, "s": (total > 0).astype(float), "k": k - n * np.log(some), "h": h / some - np.log(some)}
        return total, {name: v[:, None] for name, v in totals.items()}

    def _cut(self, levels: list, real: list[np.ndarray], distinct: np.ndarray, total: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
        """Which grams are among the most frequent of their fragment (ties by order and bytes), and the sum of their counts."""
        keep, count = self.cfg.keep_c, len(distinct)
        many = distinct > keep
        top = np.zeros((count, CAP), np.int64)
        for (_, c, _, frag, _), r in zip(levels, real):
            top += np.bincount(frag[r] * CAP + np.minimum(c[r], CAP - 1), minlength=count * CAP).reshape(count, CAP)
        more = np.cumsum(top[:, ::-1], 1)[:, ::-1]  # grams of each count or above
        least = (more >= keep).sum(1) - 1
        for i in np.flatnonzero(many & (least == CAP - 1)):  # the count of the last gram is above the table
            counts = np.concatenate([c[(frag == i) & r] for (_, c, _, frag, _), r in zip(levels, real)])
            least[i] = np.partition(counts, len(counts) - keep)[len(counts) - keep]
        least = np.where(many, least, 0)
        above = np.zeros(count, np.int64)
        for (_, c, _, frag, _), r in zip(levels, real):
            above += np.bincount(frag[r & (c > least[frag])], minlength=count)
        left, kept, out = keep - above, [], np.zeros(count)
        for (_, c, _, frag, _), r in zip(levels, real):
            same = r & (c == least[frag])
            run = np.cumsum(same)
            first = np.searchsorted(frag, np.arange(count))
            before = np.concatenate([[0], run])[first]
            k = r & ((c > least[frag]) | same & (run - before[frag] <= left[frag]))
            left = left - np.bincount(frag[same], minlength=count)
            kept.append(k)
            out += np.bincount(frag[k], c[k], minlength=count)
        return kept, out

    # --- words

    def _id(self, raw: bytes) -> int:
        """Number of a word read as UTF-8; those of the models come first."""
        got = self.ids.get(raw)
        if got is None:
            text = raw.decode("utf-8", "replace")
            got = self.vocabulary.get(text)
            if got is None:
                got = self.other.setdefault(text, len(self.vocabulary) + len(self.other))
            self.ids[raw] = got
        return got

    def _word_sums(self, word: np.ndarray, frag: np.ndarray, count: int) -> tuple[np.ndarray, dict[str, np.ndarray]]:
        """Sums and totals of fragments from the numbers of their words in order."""
        keep, orders = self.cfg.keep_w, self.cfg.max_w
        w = np.bincount(frag, minlength=count)
        total = sum(np.maximum(w - i, 0) for i in range(orders)).astype(float)
        got = np.zeros((count, self.word.sums.shape[1]))
        totals = {k: np.zeros(count) for k in ("n", "s", "k", "h")}
        totals["s"][w > 0] = 1.0
        long = total > keep
        node = [self.one[np.minimum(word, len(self.vocabulary))]]
        parts = [(frag, node[0])]
        for n in range(2, orders + 1):
            same = frag[n - 1 :] == frag[: len(frag) - n + 1]
            node.append(np.where(same, self._follow(n, node[-1][: len(same)], word[n - 1 :]), 0))
            parts.append((frag[: len(same)], node[-1]))
        plain = [((f := a)[u := (b > 0) & ~long[a]], b[u]) for a, b in parts]
        key = np.concatenate([a for a, _ in plain]) * len(self.word.sums) + np.concatenate([b for _, b in plain])
        key, c = np.unique(key, return_counts=True)
        at = [key // len(self.word.sums)], [key % len(self.word.sums)], [c]
        first = np.searchsorted(frag, np.arange(count + 1))
        ranks, some = (), np.flatnonzero(long)
        if len(some):
            used = np.flatnonzero(np.bincount(word[long[frag]]))
            text = [self._spell(x) for x in used.tolist()]
            local = np.zeros(used[-1] + 1, np.int64)
            local[used] = np.arange(len(used))
            ranks = np.zeros(len(used), np.int64), np.zeros(len(used), np.int64)
            for r, tail in zip(ranks, (" ", "")):  # as all but the last word, and as the last
                named = [x + tail for x in text]
                r[sorted(range(len(named)), key=named.__getitem__)] = np.arange(len(named))
        for i in some:
            a, b = first[i], first[i + 1]
            total[i], nodes, counts = self._long(local[word[a:b]], [x[a : b - n] for n, x in enumerate(node)], *ranks)
            for x, y in zip(at, (np.full(len(nodes), i), nodes, counts)):
                x.append(y)
        f, nodes, c = map(np.concatenate, at)
        order = np.argsort(f, kind="stable")
        f, nodes, c = f[order], nodes[order], c[order]
        self.word.add(got, f, nodes, self.word.weights(c, np.log(c), total[f], None))
        return got, {k: v[:, None] for k, v in totals.items()}, w > 0

    def _all_word_sums(self, word: np.ndarray, frag: np.ndarray, count: int) -> tuple[np.ndarray, dict, np.ndarray, dict]:
        """The same for any measures, with the bent sums: every gram has its rank."""
        rows, keep = self.word, self.cfg.keep_w
        used, w = np.unique(word, return_inverse=True)
        text, n = [self._spell(x) for x in used.tolist()], max(len(used), 1)
        inner, last = np.zeros(n, np.int64), np.zeros(n, np.int64)
        order = range(len(text))
        for r, tail in ((last, ""), (inner, " ")):  # as the last word of a gram, and as another
            named = [x + tail for x in text]
            order = sorted(order, key=named.__getitem__)
            r[order] = np.arange(len(text))
        levels, node, head, heads = [], self.one[np.minimum(word, len(self.vocabulary))], np.zeros(len(w), np.int64), 1
        for k in range(1, self.cfg.max_w + 1):
            tail = w[k - 1 :]
            if k > 1:
                head, heads = head[: len(tail)] * n + inner[w[k - 2 : len(w) - 1]], heads * n
                if count * heads * n >= 1 << 62:
                    some, head = np.unique(head, return_inverse=True)
                    heads = max(len(some), 1)
                node = np.where(frag[: len(tail)] == frag[k - 1 :], self._follow(k, node[: len(tail)], word[k - 1 :]), 0)
            f = frag[: len(tail)]
            at = np.flatnonzero(f == frag[k - 1 :])
            _, first, c = np.unique((f[at] * heads + head[at]) * n + last[tail[at]], return_index=True, return_counts=True)
            at = at[first]
            levels.append((f[at], c, node[at]))
        ranks = _ranked([(f, c, np.ones(len(f), bool)) for f, c, _ in levels], count)
        kept = [r <= keep for r in ranks]
        total, totals = self._totals([(f[k], c[k]) for (f, c, _), k in zip(levels, kept)], count)
        got, bent = np.zeros((count, rows.width)), {name: np.zeros((count, rows.m)) for name in rows.names & BENT}
        for (f, c, node), r, k in zip(levels, ranks, kept):
            at = np.flatnonzero(k & (node > 0))
            at = at[rows.row[node[at]] >= 0]
            f, c, node = f[at], c[at], node[at]
            ln, t = self._ln(c), total[f]
            rows.add(got, f, node, rows.weights(c, ln, t, None))
            rows.bend(bent, f, rows.row[node], ln - np.log(t), r[at])
        return got, totals, total > 0, bent

    def _long(self, word: np.ndarray, node: list[np.ndarray], inner: np.ndarray, last: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
        """Sum of the counts kept, and the nodes kept with their counts, of a fragment whose word grams may be too many; inner and
        last: the order of words before a blank and at the end, by which grams of one count are kept."""
        keep, found, number = self.cfg.keep_w, [], word
        for n, nodes in enumerate(node):
            if n:
                number = number[: len(nodes)] * len(inner) + word[n:]
            _, first, number, c = np.unique(number, return_index=True, return_inverse=True, return_counts=True)
            found.append((first, c, nodes[first]))
        counts = np.concatenate([c for _, c, _ in found])
        if len(counts) <= keep:
            return float(counts.sum()), *(np.concatenate([x[i][x[2] > 0] for x in found]) for i in (2, 1))
        least = np.partition(counts, len(counts) - keep)[len(counts) - keep]
        left = keep - int((counts > least).sum())
        total, out = float(counts[counts > least].sum() + least * left), ([], [])
        for n, (first, c, nodes) in enumerate(found):
            kept, same = c > least, np.flatnonzero(c == least)
            if left >= len(same):
                kept[same] = True
            elif left and (nodes[same] > 0).any():
                at = first[same]
                kept[same[np.lexsort([last[word[at + n]], *(inner[word[at + i]] for i in reversed(range(n)))])[:left]]] = True
            left = max(left - len(same), 0)
            use = kept & (nodes > 0)
            out[0].append(nodes[use])
            out[1].append(c[use])
        return total, np.concatenate(out[0]), np.concatenate(out[1])

    def _spell(self, number: int) -> str:
        if len(self.spelled) <= number:
            self.spelled = [*self.vocabulary, *self.other]
        return self.spelled[number]

    # --- answers

    def answers(self, rows: list[tuple[str, bytes]], sizes: tuple[int, ...], limits: dict | None = None) -> Iterator[tuple]:
        """(limit, size, pair, measure, preset, answer by bytes, with words, whether the truth was in the shortlist, number), of the
        fragments of (pair, bytes); the last piece of a text is dropped if it is shorter, and size 0 is the whole text. limits: name ->
        what tells of (true pair, model) whether the model is a candidate."""
        limits = limits or {"": None}
        if len(self.ids) > MEMO or not hasattr(self, "other"):
            self.ids, self.other, self.spelled = {}, {}, []
        data = b"".join(d for _, d in rows)
        length = np.array([len(d) for _, d in rows], np.int64)
        begin = np.concatenate([[0], np.cumsum(length)[:-1]])
        text = np.repeat(np.arange(len(rows)), length)
        raw = np.frombuffer(data, np.uint8)
        symbol = np.concatenate([raw.astype(np.int64) + 1, np.zeros(4, np.int64)])
        inside = np.arange(len(raw)) - begin[text]
        run = np.zeros(len(raw), np.int64)
        for i in range(self.n):
            run = run << 9 | symbol[i : i + len(raw)]
        pairs = np.array([p for p, _ in rows], object)
        by_block = self.mce or any(sizes)
        if by_block:
            grain = math.gcd(*sizes) or CHUNK
            letter = np.zeros(len(raw) + len(rows) * self.n + self.n, np.int64)  # zeros behind every text
            place_ = np.arange(len(raw)) + text * self.n
            letter[place_] = self.letter[symbol[: len(raw)]]
            deep = [d[place_] for d in self._paths(letter, len(letter) - self.n)]
            n_blocks = -(-length // grain)
            first_block = np.concatenate([[0], np.cumsum(n_blocks)[:-1]])
            block_start = np.flatnonzero(inside % grain == 0)
            blocks = self._block_sums(deep[-1], block_start)
        blank = _BLANK[raw]
        whole = None
        if self.word is not None:
            opens, closes = self._edges(blank, inside == 0, inside == length[text] - 1)
            whole = np.full(len(raw) + 1, -1, np.int64), np.full(len(raw) + 1, -1, np.int64)
            whole[0][opens], whole[1][opens] = closes, [self._id(data[a:b]) for a, b in zip(opens.tolist(), closes.tolist())]
        for size in sizes:
            pieces = (length > 0).astype(np.int64) if size == 0 else length // size
            if size == 0 and (length == 0).any():
                for pair, n in zip(*np.unique(pairs[length == 0].astype(str), return_counts=True)):
                    yield from ((k, size, str(pair), name, preset, None, None, False, int(n)) for k in limits for name in self.names for preset in self.presets)
            count = int(pieces.sum())
            if not count:
                continue
            owner = np.repeat(np.arange(len(rows)), pieces)
            base = np.concatenate([[0], np.cumsum(pieces)[:-1]])
            frag = base[text] if size == 0 else base[text] + inside // size
            at = slice(None) if size == 0 else np.flatnonzero(inside < (pieces * size)[text])
            frag, here = frag[at], inside[at]
            lengths = length[owner] if size == 0 else np.full(count, size)
            rest = lengths[frag] - (here if size == 0 else here % size)
            masks = np.array([((1 << 9 * self.n) - 1) >> 9 * (self.n - k) << 9 * (self.n - k) for k in range(self.n + 1)], np.int64)
            self._positions = len(frag)
            key = run[at] & masks[np.minimum(rest, self.n)] | frag << 9 * self.n
            linear = None
            if by_block and (size or self.mce):
                held = n_blocks[owner] if size == 0 else np.full(count, size // grain)
                begins = first_block[owner] + (0 if size == 0 else (np.arange(count) - base[owner]) * (size // grain))
                starts = np.concatenate([[0], np.cumsum(held)[:-1]])
                linear = np.add.reduceat(blocks[np.repeat(begins - starts, held) + np.arange(int(held.sum()))], starts, 0)
                if size:
                    end = begin[owner] + (np.arange(count) - base[owner] + 1) * size
                    for i in range(1, min(self.n, size + 1)):
                        short, full = deep[i - 1][end - i], deep[-1][end - i]
                        other = np.flatnonzero(short != full)
                        linear[other] += self.byte.sums[short[other]] - self.byte.sums[full[other]]
            byte = (self._byte_sums if self.mce else self._all_byte_sums)(key, lengths, linear)
            words = None
            if self.word is not None:
                bl = blank[at]
                first, last = (here == 0, rest == 1) if size == 0 else (here % size == 0, rest == 1)
                opens, closes = self._edges(bl, first, last)
                f = frag[opens]
                place = opens if size == 0 else at[opens]
                ends = place + (closes - opens)
                number = np.where(whole[0][place] == ends, whole[1][place], -1)
                cut = np.flatnonzero(number < 0)
                number[cut] = [self._id(data[a:b]) for a, b in zip(place[cut].tolist(), ends[cut].tolist())]
                words = (self._word_sums if self.mce else self._all_word_sums)(number, f, count)
            yield from self._choices(size, pairs[owner], byte, words, limits)

    @staticmethod
    def _edges(blank: np.ndarray, first: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Where words begin, and behind their ends."""
        before, after = np.concatenate([[True], blank[:-1]]), np.concatenate([blank[1:], [True]])
        return np.flatnonzero(~blank & (before | first)), np.flatnonzero(~blank & (after | last)) + 1

    def _score(self, name: str, preset: str, rows: _Rows, x: np.ndarray | dict, totals: dict, own: dict, keep: int) -> np.ndarray:
        if self.mce:
            return rows.floor * (totals["s"] + own["s"]) + x[:, rows.m :] + x[:, : rows.m]
        return np.broadcast_to(value(name, preset, x, totals, own, self.cfg.floor, keep), (len(totals["s"]), rows.m))

    def _choices(self, size: int, truth: np.ndarray, byte: tuple, words: tuple | None, limits: dict) -> Iterator[tuple]:
        names, m = self.s.pairs, len(self.s.pairs)
        kinds, code = np.unique(truth.astype(str), return_inverse=True)
        plain = [own(p) for p in names]
        right = np.array([[p == q for p in plain] for q in kinds])[code]
        allowed = {k: limit and np.array([[limit(str(q), p) for p in names] for q in kinds])[code] for k, limit in limits.items()}
        got, word = byte[0], words and words[0]
        if not self.mce:
            got, word = self.byte.read(got, byte[2]), words and self.word.read(word, words[3])
        seen: list[tuple] = []
        for name in self.names:
            for preset in self.presets:
                sign = 1.0 if best_is_max(name, preset) else -1.0
                c = sign * self._score(name, preset, self.byte, got, byte[1], self.s.byte.totals, self.cfg.keep_c)
                w = np.zeros(c.shape)
                if words is not None:
                    with np.errstate(divide="ignore", invalid="ignore"):
                        w[words[2]] = np.nan_to_num(sign * self._score(name, preset, self.word, word, words[1], self.s.word.totals, self.cfg.keep_w)[words[2]], nan=0.0)
                same = next((r for a, b, r in seen if (a[0] == c[0]).all() and np.array_equal(a, c) and np.array_equal(b, w)), None)
                if same is None:
                    same = [x for k, limit in allowed.items() for x in self._chosen(k, c, w, limit, code, right)]
                    seen.append((c, w, same))
                yield from ((k, size, str(kinds[x]), name, preset, plain[one], plain[two], hit, n) for k, x, one, two, hit, n in same)

    @staticmethod
    def _grains(c: np.ndarray) -> np.ndarray:
        """Scores in units of the decimals that count; the least for none."""
        c = c * 10.0**TIE_DECIMALS
        np.rint(c, out=c)
        c[np.isnan(c)] = -np.inf
        return c

    def _chosen(self, variant: str, c: np.ndarray, w: np.ndarray, limit: np.ndarray | None, code: np.ndarray, right: np.ndarray) -> Iterator[tuple]:
        """(variant, true pair, answer by bytes, with words, whether the truth was in the shortlist, number) by scores of which the
        largest are best."""
        m = c.shape[1]
        directed = self._grains(c)
        if limit is not None:
            directed = np.where(limit, directed, -np.inf)
        order = np.argsort(-directed, axis=1, kind="stable")[:, : self.cfg.t]
        short = np.sort(order, axis=1)
        score = self._grains(np.take_along_axis(c, short, 1) + self.cfg.a * np.take_along_axis(w, short, 1))
        if limit is not None:
            score = np.where(np.take_along_axis(directed, short, 1) > -np.inf, score, -np.inf)
        best = short[np.arange(len(c)), np.argmax(score, axis=1)]
        near = np.take_along_axis(right, order, 1).any(1)
        keys, counts = np.unique(((code * m + order[:, 0]) * m + best) * 2 + near, return_counts=True)
        for x, n in zip(keys.tolist(), counts.tolist()):
            x, hit = divmod(x, 2)
            x, two = divmod(x, m)
            x, one = divmod(x, m)
            yield variant, x, one, two, bool(hit), n


def own(name: str) -> str:
    """The pair of a model, without the name of its variant."""
    return name.rpartition("|")[2]


CONFUSION = "variant string, size int, pair string, measure string, preset string, a double, t int, cn string, cwn string, short boolean, n long"


def confusions(docs: DataFrame, sizes: tuple[int, ...], scorer, names: list[str], presets: tuple[str, ...], limits: dict | None = None) -> DataFrame:
    """What kernel.confusions gives for the fragments of (lang, text) in all encodings, by variant: texts go to the tasks whole and once,
    and are encoded and cut there."""
    shared = docs.sparkSession.sparkContext.broadcast(scorer)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        b, total = Batch(shared.value, names, presets), {}

        def add(rows: list[tuple[str, bytes]]) -> None:
            for *key, n in b.answers(rows, sizes, limits):
                total[tuple(key)] = total.get(tuple(key), 0) + n

        held, size = [], 0
        for part in batches:
            for lang, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                for pair, e in pairs_of(lang):
                    held.append((pair, encode_bytes(text or "", e)))
                    size += len(held[-1][1])
                    if size >= CHUNK:
                        add(held)
                        held, size = [], 0
        if held:
            add(held)
        rows = [(*key[:5], b.cfg.a, b.cfg.t, *key[5:], n) for key, n in total.items()]
        kinds = (pa.string(), pa.int32(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.int32(), pa.string(), pa.string(), pa.bool_(), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(list(zip(*rows)) or [()] * len(kinds), kinds)], [x.split()[0] for x in CONFUSION.split(", ")])

    spread = docs.select(F.col("lang").cast("string"), F.col("text").cast("string")).repartition(docs.sparkSession.sparkContext.defaultParallelism * 4)
    keys = ["variant", "size", "pair", "measure", "preset", "a", "t", "cn", "cwn", "short"]
    return spread.mapInArrow(kernel, CONFUSION).groupBy(*keys).agg(F.sum("n").alias("n"))
