"""Byte-level BPE: encoding by a lazily determinised transducer, streaming decoding.

The tokens of a text's prefix are determined from left to right: a token may follow another if the two, joined,
encode to themselves, and exactly one token that ends at a position fits what comes before. The transducer reads
bytes and holds the positions where a later token may still begin, each with the tokens up to there that aren't out
yet. What all of these agree on is emitted; no position stays longer than the longest token, so the lookahead is
bounded. Sets of such positions are the states; they and their transitions are made when first needed and kept.

Beyond a bounded number of states they are forgotten and made anew; nothing but the transducer encodes.

Texts are first split by the pattern of the vocabulary; encoded pieces are kept in a cache of bounded size.
Decoding is a UTF-8 state machine over bytes, compiled to moves by whole tokens; it keeps an unfinished character
until its last byte comes.

Defined results: a null text has null tokens and count null; an empty text has no tokens. Bytes that aren't UTF-8
decode to U+FFFD, one for each maximal ill-formed part. Special tokens aren't recognised in texts. Repeated rows
each get their row; a null doc_id stays null. In :func:`with_tokens` all columns stay; columns of docs named as the
new ones are replaced.
"""

from __future__ import annotations

import base64
import gc
import re
import struct
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_and_text, read

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: The same for texts of Latin-1 characters alone, with the classes written out: the standard engine is twice as fast.
_L, _N, _S = "A-Za-z\xaa\xb5\xba\xc0-\xd6\xd8-\xf6\xf8-\xff", "0-9\xb2\xb3\xb9\xbc-\xbe", "\t\n\x0b\x0c\r \x85\xa0"
LATIN = rf"'s|'t|'re|'ve|'m|'ll|'d| ?[{_L}]+| ?[{_N}]+| ?[^{_S}{_L}{_N}]+|[{_S}]+(?![^{_S}])|[{_S}]+"
CACHE = 500_000
STATES = 150_000
PAIRS = 1_000_000
SCHEMA = "doc_id long, n_tokens int, tokens array<int>, roundtrip boolean"


def load(path: str = VOCABULARY) -> dict[bytes, int]:
    """Token -> rank of a vocabulary file of one base64 token and its rank a line."""
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


def merge(ranks: dict[bytes, int], piece: bytes) -> list[int]:
    """Reference encoding: join the pair of least rank, leftmost first, until none can be joined."""
    parts = [piece[i : i + 1] for i in range(len(piece))]
    while len(parts) > 1:
        best = min(range(len(parts) - 1), key=lambda i: ranks.get(parts[i] + parts[i + 1], 1 << 60))
        if parts[best] + parts[best + 1] not in ranks:
            break
        parts[best : best + 2] = [parts[best] + parts[best + 1]]
    return [ranks[p] for p in parts]


def last_merge(ranks: dict[bytes, int], token: bytes) -> tuple[int, int] | None:
    """The two tokens that the last merge of a token joins; None for single bytes and for tokens no merges lead to."""
    parts = [token[i : i + 1] for i in range(len(token))]
    while len(parts) > 2:
        best = min(range(len(parts) - 1), key=lambda i: ranks.get(parts[i] + parts[i + 1], 1 << 60))
        if parts[best] + parts[best + 1] not in ranks:
            return None
        parts[best : best + 2] = [parts[best] + parts[best + 1]]
    return (ranks[parts[0]], ranks[parts[1]]) if len(parts) == 2 else None


class Transducer:
    """The transducer of a vocabulary. State 0 is the start of a piece.

    A state is a tuple of (trie node, tokens not out yet, token before) for each position a later token may begin
    at; the last one is the position just reached, whose node is the root. States and moves are made when first needed.
    Beyond ``max_states`` all but the one at hand are forgotten and made anew, so memory is bounded and every piece
    goes through the transducer.
    """

    def __init__(self, ranks: dict[bytes, int], max_states: int = STATES):
        self.ranks, self.max_states = ranks, max_states
        self.bytes = {r: t for t, r in ranks.items()}
        self.children: list[dict[int, int]] = [{}]
        self.token: list[int | None] = [None]
        for t, r in ranks.items():
            node = 0
            for b in t:
                nxt = self.children[node].get(b)
                if nxt is None:
                    nxt = self.children[node][b] = len(self.children)
                    self.children.append({})
                    self.token.append(None)
                node = nxt
            self.token[node] = r
        self.split = {t: r for t, r in ((t, last_merge(ranks, b)) for b, t in ranks.items()) if r}
        self.joined = {pair: t for t, pair in self.split.items()}
        self.pairs: dict[int, bool] = {}
        self.flushes = 0
        self._empty()

    def _empty(self) -> None:
        start = ((0, (), None),)
        self.states, self.number = [start], {start: 0}
        self.moves: dict[int, tuple[int, tuple[int, ...]]] = {}
        if len(self.pairs) > PAIRS:
            self.pairs.clear()

    def _state(self, key: tuple) -> int:
        n = self.number.get(key)
        if n is None:
            n = self.number[key] = len(self.states)
            self.states.append(key)
        return n

    def follows(self, before: int | None, token: int) -> bool:
        """Whether the two tokens side by side stay as they are.

        They don't if a part at the end of the first and one at the beginning of the second join into a token before the
        merges that made these parts would have happened. The parts are undone from the latest merge back.
        """
        if before is None:
            return token in self.split or len(self.bytes[token]) == 1
        key = before << 32 | token
        ok = self.pairs.get(key)
        if ok is None:
            a, b, limit, joined, split = before, token, 1 << 60, self.joined, self.split
            ok = True
            while True:
                if joined.get((a, b), limit) < limit:
                    ok = False
                    break
                # undo the later of the two last merges; at equal parts the one on the right
                if a > b:
                    parts = split.get(a)
                    if parts:
                        limit, a = a, parts[1]
                    else:
                        parts = split.get(b)
                        if not parts:
                            break
                        limit, b = b + 1, parts[0]
                else:
                    parts = split.get(b)
                    if parts:
                        limit, b = b + 1, parts[0]
                    else:
                        parts = split.get(a)
                        if not parts:
                            break
                        limit, a = a, parts[1]
            self.pairs[key] = ok
        return ok

    def step(self, state: int, byte: int) -> tuple[int, tuple[int, ...]]:
        """The state after a byte and the tokens that are certain now."""
        children, token = self.children, self.token
        live, reached = [], None
        for node, held, before in self.states[state]:
            nxt = children[node].get(byte)
            if nxt is None:
                continue
            t = token[nxt]
            if t is not None and reached is None and self.follows(before, t):
                reached = held + (t,), t
            if children[nxt]:
                live.append((nxt, held, before))
        if not live:  # nothing but the position just reached: all is certain
            out = self._state(((0, (), reached[1]),)), reached[0]
        else:
            live.append((0, *reached))
            first, k = live[0][1], 0
            for x in zip(*[held for _, held, _ in live]):
                if x.count(x[0]) < len(x):
                    break
                k += 1
            out = self._state(tuple((node, held[k:], before) for node, held, before in live) if k else tuple(live)), first[:k]
        self.moves[state << 8 | byte] = out
        return out

    def encode(self, piece: bytes) -> tuple[int, ...]:
        """The tokens of one piece of text."""
        state, out, get = 0, [], self.moves.get
        for b in piece:
            move = get(state << 8 | b)
            if move is None:
                if len(self.states) >= self.max_states:
                    here = self.states[state]
                    self._empty()
                    self.flushes += 1
                    state, get = self._state(here), self.moves.get
                move = self.step(state, b)
            state, sure = move
            if sure:
                out += sure
        return (*out, *self.states[state][-1][1])


def finder(pattern: str = PATTERN):
    """The function that splits a text into pieces."""
    general = regex.compile(pattern).findall
    if pattern != PATTERN:
        return general
    latin = re.compile(LATIN).findall

    def find(text: str) -> list[str]:
        if not text.isascii():
            try:
                text.encode("latin-1")
            except UnicodeEncodeError:
                return general(text)
        return latin(text)

    return find


class Encoder(dict):
    """Piece -> its tokens as packed 32-bit integers; misses go through the transducer. :meth:`trim` empties it beyond
    ``limit`` pieces."""

    def __init__(self, ranks: dict[bytes, int], pattern: str = PATTERN, limit: int = CACHE):
        super().__init__()
        self.transducer, self.find, self.limit = Transducer(ranks), finder(pattern), limit

    def __missing__(self, piece: str) -> bytes:
        out = self.transducer.encode(piece.encode("utf-8", "surrogatepass"))
        self[piece] = out = struct.pack(f"={len(out)}i", *out)
        return out

    def trim(self) -> None:
        if len(self) > self.limit:
            self.clear()

    def packed(self, text: str) -> bytes:
        return b"".join(map(self.__getitem__, self.find(text)))

    def encode(self, text: str) -> list[int]:
        return np.frombuffer(self.packed(text), np.int32).tolist()


@lru_cache(2)
def encoder(vocabulary: str = VOCABULARY, pattern: str = PATTERN) -> Encoder:
    """The encoder of this process; tasks that run one after another in a worker share it.

    Its tables are many small tuples without cycles, which the collector would walk again and again: it is told to leave
    them alone and to look at new objects less often.
    """
    out = Encoder(load(vocabulary), pattern)
    gc.freeze()
    gc.set_threshold(100_000, 50, 100)
    return out


def utf8_table() -> list[list[int]]:
    """Moves of the UTF-8 state machine: state -> byte -> state, -1 where the byte can't follow.

    State 0 is between characters; 1, 2 and 3 await as many continuation bytes; 4 and 5 the second byte after E0 and ED, 6
    and 7 that after F0 and F4, whose ranges are narrower.
    """
    table = [[-1] * 256 for _ in range(8)]

    def move(state: int, first: int, last: int, to: int) -> None:
        table[state][first : last + 1] = [to] * (last + 1 - first)

    for first, last, to in ((0x00, 0x7F, 0), (0xC2, 0xDF, 1), (0xE0, 0xE0, 4), (0xE1, 0xEC, 2), (0xED, 0xED, 5), (0xEE, 0xEF, 2), (0xF0, 0xF0, 6), (0xF1, 0xF3, 3), (0xF4, 0xF4, 7)):
        move(0, first, last, to)
    for state, first, last, to in ((1, 0x80, 0xBF, 0), (2, 0x80, 0xBF, 1), (3, 0x80, 0xBF, 2), (4, 0xA0, 0xBF, 1), (5, 0x80, 0x9F, 1), (6, 0x90, 0xBF, 2), (7, 0x80, 0x8F, 2)):
        move(state, first, last, to)
    return table


UTF8 = utf8_table()


class StreamDecoder:
    """Tokens in, text out, in pieces of any size, by a state machine over bytes that is compiled to one over tokens.

    What is read of an unfinished character is the state: its bytes say which state of the byte machine it is. The move of
    a state by a token, its text and the state after it, is made by running the byte machine over the token once, and kept;
    tokens are finitely many and so are beginnings of characters. Tokens of whole characters leave the state between characters,
    so runs of them are looked up and joined at once.
    """

    def __init__(self, token_bytes: dict[int, bytes]):
        self.token_bytes, self.pending = token_bytes, b""
        self.moves: dict[tuple[bytes, int], tuple[bytes, str]] = {}
        self.whole: dict[int, str] = {}
        for t in token_bytes:
            rest, text = self.run(b"", token_bytes[t])
            if not rest:
                self.whole[t] = text

    @staticmethod
    def run(pending: bytes, data: bytes) -> tuple[bytes, str]:
        """What is unfinished after data, and the text up to there; each maximal ill-formed part is one U+FFFD."""
        if not pending and data.isascii():
            return b"", data.decode("ascii")
        state = 0
        for b in pending:
            state = UTF8[state][b]
        held, out = bytearray(pending), []
        for b in data:
            to = UTF8[state][b]
            if to < 0 and state:  # the character broke off; this byte begins another
                out.append("\ufffd")
                held.clear()
                to = UTF8[0][b]
            if to < 0:
                out.append("\ufffd")
                to = 0
            else:
                held.append(b)
                if to == 0:
                    out.append(held.decode())
                    held.clear()
            state = to
        return bytes(held), "".join(out)

    def feed(self, tokens: Iterable[int]) -> str:
        tokens = tokens if isinstance(tokens, list) else list(tokens)
        if not self.pending:
            try:
                return "".join([self.whole[t] for t in tokens])
            except KeyError:
                pass
        out, state, moves = [], self.pending, self.moves
        for t in tokens:
            move = moves.get((state, t))
            if move is None:
                move = moves[state, t] = self.run(state, self.token_bytes[t])
            state, text = move
            out.append(text)
        self.pending = state
        return "".join(out)

    def finish(self) -> str:
        pending, self.pending = self.pending, b""
        return "\ufffd" if pending else ""


def _arrays(rows: list[bytes | None]) -> tuple[pa.Array, pa.Array]:
    """Packed tokens as arrays, and how many there are."""
    none, size = np.array([r is None for r in rows], bool), np.array([len(r) // 4 if r else 0 for r in rows], np.int32)
    ends = np.zeros(len(rows) + 1, np.int32)
    np.cumsum(size, out=ends[1:])
    flat = np.frombuffer(b"".join(r for r in rows if r), np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(flat), mask=pa.array(none)), pa.array(size, mask=none)


def encode(docs: DataFrame, vocabulary: str = VOCABULARY, pattern: str = PATTERN) -> DataFrame:
    """(doc_id, n_tokens, tokens, roundtrip) of every document; roundtrip: its tokens decode to the text."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = encoder(vocabulary, pattern)
        decoder = StreamDecoder(coder.transducer.bytes)
        for whole in batches:
            for start in range(0, whole.num_rows, 512):
                batch = whole.slice(start, 512)
                texts = batch.column(1).to_pylist()
                rows, same = [], []
                for t in texts:
                    coder.trim()
                    ids = None if t is None else coder.packed(t)
                    rows.append(ids)
                    same.append(None if ids is None else decoder.feed(np.frombuffer(ids, np.int32).tolist()) + decoder.finish() == t)
                arrays, counts = _arrays(rows)
                yield pa.RecordBatch.from_arrays([batch.column(0), counts, arrays, pa.array(same, pa.bool_())], ["doc_id", "n_tokens", "tokens", "roundtrip"])

    return id_and_text(docs).mapInArrow(kernel, SCHEMA)


def decode(encoded: DataFrame, vocabulary: str = VOCABULARY) -> DataFrame:
    """(doc_id, text) from (doc_id, tokens); unknown tokens raise KeyError."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decoder = StreamDecoder({r: t for t, r in load(vocabulary).items()})
        for batch in batches:
            texts = [None if ids is None else decoder.feed(ids) + decoder.finish() for ids in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["doc_id", "text"])

    return encoded.select(F.col("doc_id").cast("long").alias("doc_id"), "tokens").mapInArrow(kernel, "doc_id long, text string")


def with_tokens(docs: DataFrame, text_col: str = "text", vocabulary: str = VOCABULARY, pattern: str = PATTERN) -> DataFrame:
    """docs with the columns tokens and n_tokens."""

    def run(texts: pa.Array) -> pa.Array:
        coder, rows = encoder(vocabulary, pattern), []
        for t in texts.to_pylist():
            coder.trim()
            rows.append(None if t is None else coder.packed(t))
        return _arrays(rows)[0]

    out = docs.withColumn("tokens", F.arrow_udf(run, "array<int>")(F.col(text_col).cast("string")))
    return out.withColumn("n_tokens", F.when(F.col("tokens").isNotNull(), F.size("tokens")))


def op6_bpe(spark, sf_dir: str) -> DataFrame:
    return encode(read(spark, sf_dir, "documents"))
