"""Token counts of a byte-level BPE by finite-state transducers.

Two deterministic transducers replace the tokenizer library. The first splits a text into pretokens: its
symbols are character classes with their right context, and each transition carries the number of pretokens
that it opens. The text is cut into equal chunks, each chunk becomes a map from entry state to exit state, and
a parallel prefix scan composes the maps, so that all chunks then run at once from their true entry states.
The second reads a pretoken's bytes and each transition carries the change of the number of emitted tokens.
Its state is the longest suffix that may still grow into a token, with the last token and the relative count
at each place in that suffix; states are compiled when first met and merged when equal.

Nulls and empty texts have 0 bytes and tokens. A special token's string inside a text is one token, as the
library has it by default. Rows that repeat are counted each; columns beyond doc_id and text are ignored.
"""

from __future__ import annotations

import json
import struct
from functools import lru_cache
from pathlib import Path

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import portions, ship, slices

CHUNK = 64
#: The count transducer is compiled anew between batches when it has more states than this (about 0.3 kB each).
MOST_STATES = 400_000

L, N, O, Q2, Q3, W, LAST_SPACE, LAST_OTHER = range(8)  # symbols; +8 at the start of a text
END, IN_L, IN_N, IN_O, PREFIX, IN_W, REST1, REST2 = range(8)  # states


def pretoken_transducer() -> tuple[np.ndarray, np.ndarray]:
    """Next state and opened pretokens, at symbol * 8 + state."""
    go, opens = np.zeros((16, 8), np.uint8), np.zeros((16, 8), np.uint8)
    for first in (False, True):
        for symbol in range(8):
            for state in range(8):
                now = END if first else state
                if now in (REST1, REST2):
                    to, new = (END if now == REST1 else REST1), 0
                elif symbol in (L, N):
                    own = IN_L if symbol == L else IN_N
                    to, new = own, int(now not in (own, PREFIX))
                elif symbol in (O, Q2, Q3):
                    new = int(now not in (IN_O, PREFIX))
                    to = {Q2: REST1, Q3: REST2}.get(symbol, IN_O) if new else IN_O
                elif symbol == W:
                    to, new = IN_W, int(now != IN_W)
                else:
                    to, new = (PREFIX if symbol == LAST_SPACE else END), 1
                go[symbol + 8 * first, state], opens[symbol + 8 * first, state] = to, new
    return go.ravel(), opens.ravel()


@lru_cache(maxsize=1)
def character_classes() -> np.ndarray:
    """L, N, O or W for each code point."""
    table = np.full(0x110000, O, np.uint8)
    points = [*range(0xD800), *range(0xE000, 0x110000)]
    text = "".join(map(chr, points))
    for kind, pattern in ((L, r"\p{L}+"), (N, r"\p{N}+"), (W, r"\p{White_Space}+")):
        for m in regex.finditer(pattern, text):
            a, b = (x + 0x800 * (x >= 0xD800) for x in (m.start(), m.end() - 1))
            table[a : b + 1] = kind
    table[0xD800:0xE000] = O
    return table


def scan(symbols: np.ndarray, go: np.ndarray, opens: np.ndarray) -> np.ndarray:
    """What each transition opens, by composing chunk state maps in a prefix scan. The first symbol is a text's first."""
    n = len(symbols)
    rows = -(-n // CHUNK)
    s = np.zeros(rows * CHUNK, np.int64)
    s[:n] = symbols
    s = s.reshape(rows, CHUNK).T * 8
    maps = np.broadcast_to(np.arange(8, dtype=np.uint8), (rows, 8))
    for k in range(CHUNK):
        maps = go[s[k][:, None] + maps]
    step = 1
    while step < rows:
        maps = np.concatenate((maps[:step], np.take_along_axis(maps[step:], maps[:-step].astype(np.int64), axis=1)))
        step *= 2
    state = np.zeros(rows, np.uint8)
    state[1:] = maps[:-1, 0]
    out = np.empty((CHUNK, rows), np.uint8)
    for k in range(CHUNK):
        at = s[k] + state
        out[k] = opens[at]
        state = go[at]
    return out.T.ravel()[:n]


def byte_alphabet() -> dict[str, int]:
    """The printable stand-ins of bytes in a byte-level vocabulary file: printable Latin-1 for itself, others from 256 on."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    others = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(others)}


class Transitions:
    """From (state, byte) to (state, change of the count): an open hash table whose lookups run on whole arrays."""

    def __init__(self, bits: int = 17):
        self.bits, self.used = bits, 0
        self.key = np.full(1 << bits, -1, np.int64)
        self.to = np.zeros(1 << bits, np.int32)
        self.adds = np.zeros(1 << bits, np.int8)

    def slot(self, key):
        return (key * 0x9E3779B1 >> 7) & ((1 << self.bits) - 1)

    def put(self, key: int, to: int, adds: int) -> None:
        if 2 * self.used >= 1 << self.bits:
            old = self.key, self.to, self.adds
            self.__init__(self.bits + 1)
            full = np.flatnonzero(old[0] >= 0)
            for k, t, a in zip(*(x[full].tolist() for x in old)):
                self.put(k, t, a)
        at = self.slot(key)
        while self.key[at] >= 0:
            at = (at + 1) & ((1 << self.bits) - 1)
        self.key[at], self.to[at], self.adds[at] = key, to, adds
        self.used += 1

    def find(self, key: np.ndarray) -> np.ndarray:
        """The place of each key, -1 if it isn't there."""
        at = self.slot(key)
        got = self.key[at]
        odd = np.flatnonzero(got != key)
        while len(odd):
            absent = got[odd] < 0
            at[odd[absent]] = -1
            odd = odd[~absent]
            at[odd] = (at[odd] + 1) & ((1 << self.bits) - 1)
            got[odd] = self.key[at[odd]]
            odd = odd[got[odd] != key[odd]]
        return at


class CountTransducer:
    """The lazily compiled transducer from a pretoken's bytes to changes of its token count."""

    def __init__(self, path: str):
        model = json.loads(Path(path).read_text(encoding="utf-8"))
        alphabet = byte_alphabet()
        self.specials = [x["content"] for x in model["added_tokens"]]
        special = set(self.specials)
        self.ids = {bytes(alphabet[c] for c in t): i for t, i in model["model"]["vocab"].items() if t not in special}
        self.parts: dict[int, tuple[int, int]] = {}
        self.rank: dict[int, int] = {}
        self.merged: dict[tuple[int, int], int] = {}
        for rank, merge in enumerate(model["model"]["merges"]):
            a, b = (bytes(alphabet[c] for c in x) for x in (merge if isinstance(merge, list) else merge.split(" ")))
            pair, whole = (self.ids[a], self.ids[b]), self.ids[a + b]
            self.merged[pair] = whole
            if whole not in self.parts:
                self.parts[whole], self.rank[whole] = pair, rank
        self.pair_rank = {pair: self.rank[t] for pair, t in self.merged.items() if self.parts[t] == pair}
        self.prefixes = {t[:i] for t in self.ids for i in range(1, len(t))}
        self.pairs: dict[tuple[int, int], bool] = {}
        self.whole: dict[int, bool] = {}
        self.reset()

    def reset(self) -> None:
        self.about: list[bytes] = []
        self.states: dict[bytes, int] = {}
        self.state(b"", (-1,), (0,))
        self.table = Transitions()

    def state(self, tail: bytes, last: tuple[int, ...], count: tuple[int, ...]) -> int:
        """The number of the state that is so described, given to it now if it is new."""
        packed = bytes((len(tail),)) + tail + struct.pack(f"{2 * len(last)}i", *last, *count)
        if (number := self.states.get(packed)) is None:
            number = self.states[packed] = len(self.about)
            self.about.append(packed)
        return number

    def apart(self, a: int, b: int, most: int = 1 << 60) -> bool:
        """Whether no merge of a rank under most joins bytes of a and b while a, then b, are put together.

        Goes back in time along a's right edge and b's left edge: of the two parts that meet, the later made
        is taken apart; a merge of the two counts if it comes before either part is used up.
        """
        used_a = used_b = most
        while True:
            rank = self.pair_rank.get((a, b))
            if rank is not None and rank < used_a and rank <= used_b and rank < most:
                return False
            made_a, made_b = self.rank.get(a, -1), self.rank.get(b, -1)
            if made_a < 0 and made_b < 0:
                return True
            if made_a > made_b:
                used_a, a = made_a, self.parts[a][1]
            else:
                used_b, b = made_b, self.parts[b][0]

    def reachable(self, token: int) -> bool:
        """Whether the token's own bytes give this one token."""
        if token not in self.parts:
            return True
        if token not in self.whole:
            a, b = self.parts[token]
            self.whole[token] = self.reachable(a) and self.reachable(b) and self.apart(a, b, self.rank[token])
        return self.whole[token]

    def compile(self, state: int, byte: int) -> None:
        packed = self.about[state]
        d = packed[0]
        both = struct.unpack(f"{2 * d + 2}i", packed[d + 1 :])
        last, count = both[: d + 1], both[d + 1 :]
        window = packed[1 : d + 1] + bytes((byte,))
        for n in range(len(window), 0, -1):
            token = self.ids.get(window[-n:])
            if token is None:
                continue
            before = last[d + 1 - n]
            if before != -1:
                ok = self.pairs.get((before, token))
                if ok is None:
                    ok = self.pairs[before, token] = self.reachable(token) and self.apart(before, token)
            else:
                ok = self.reachable(token)
            if ok:
                break
        else:
            raise ValueError("the vocabulary lacks a byte")
        now = count[d + 1 - n] + 1
        keep = next((n for n in range(len(window), 0, -1) if window[-n:] in self.prefixes), 0)
        last, count = (*last, token), (*count, now)
        tail = window[len(window) - keep :]
        # a place from which no token can grow any more is blotted out, so that more states are equal
        live = [n == 0 or tail[keep - n :] in self.prefixes for n in range(keep, -1, -1)]
        to = self.state(tail, tuple(t if a else -2 for t, a in zip(last[-keep - 1 :], live)), tuple(c - now if a else 0 for c, a in zip(count[-keep - 1 :], live)))
        self.table.put(state * 256 + byte, to, now)

    def run(self, data: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Tokens of each pretoken, all run side by side from the longest to the shortest."""
        order = np.argsort(-size, kind="stable")
        begin = start[order]
        live = np.searchsorted(-size[order], -np.arange(int(size.max()) if len(size) else 0), side="left")
        state, total = np.zeros(len(order), np.int32), np.zeros(len(order), np.int64)
        for k, m in enumerate(live.tolist()):
            key = state[:m].astype(np.int64) * 256 + data[begin[:m] + k]
            at = self.table.find(key)
            if (missing := at < 0).any():
                for x in np.unique(key[missing]).tolist():
                    self.compile(x >> 8, x & 255)
                at = self.table.find(key)
            total[:m] += self.table.adds[at]
            state[:m] = self.table.to[at]
        out = np.empty(len(order), np.int64)
        out[order] = total
        return out


class TokenCounter:
    def __init__(self, path: str):
        self.counts = CountTransducer(path)
        self.go, self.opens = pretoken_transducer()
        specials = sorted((s for s in self.counts.specials if s), key=len, reverse=True)
        self.special = regex.compile("|".join(map(regex.escape, specials))) if specials else None

    def __call__(self, texts: list[str | None]) -> np.ndarray:
        texts = [t or "" for t in texts]
        out = np.zeros(len(texts), np.int64)
        for i, j in slices(texts):
            if len(self.counts.about) > MOST_STATES:
                self.counts.reset()
            out[i:j] = self._count(texts[i:j])
        return out

    def _count(self, texts: list[str]) -> np.ndarray:
        out, pieces, owner = np.zeros(len(texts), np.int64), [], []
        for i, t in enumerate(texts):
            parts = self.special.split(t) if self.special and self.special.search(t) else [t]
            out[i] = len(parts) - 1
            for p in parts:
                if p:
                    pieces.append(p)
                    owner.append(i)
        if not pieces:
            return out
        joined = "".join(pieces)
        cp = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
        ends = np.cumsum([len(p) for p in pieces])
        first = np.zeros(len(cp) + 1, bool)
        first[0] = True
        first[ends] = True  # also behind the last
        c = character_classes()[cp]
        ahead = np.append(c[1:], O)
        symbol = c.copy()
        space = c == W
        last = space & (ahead != W) & ~first[1:]
        symbol[space] = W
        symbol[last] = LAST_OTHER
        symbol[last & (cp == 32)] = LAST_SPACE
        for at in np.flatnonzero(cp == 39).tolist():
            if not first[at + 1]:
                a = joined[at + 1]
                if a in "stmd":
                    symbol[at] = Q2
                elif a in "rvl" and not first[at + 2] and joined[at + 1 : at + 3] in ("re", "ve", "ll"):
                    symbol[at] = Q3
        symbol[first[:-1]] += 8
        start = np.flatnonzero(scan(symbol, self.go, self.opens))
        width = 1 + (cp >= 0x80).astype(np.int64) + (cp >= 0x800) + (cp >= 0x10000)
        place = np.concatenate(([0], np.cumsum(width)))
        data = np.frombuffer(joined.encode("utf-8", "surrogatepass"), np.uint8)
        begin = place[start]
        n = self.counts.run(data, begin, np.diff(np.append(begin, len(data))))
        piece = np.searchsorted(ends, start, side="right")
        np.add.at(out, np.asarray(owner), np.bincount(piece, weights=n, minlength=len(pieces)).astype(np.int64))
        return out


@lru_cache(maxsize=2)
def counter(path: str) -> TokenCounter:
    """One compiled counter for each Python worker, kept from task to task."""
    return TokenCounter(path)


def token_counts(docs: DataFrame, path: str, limit: int = 512) -> DataFrame:
    """doc_id, n_bytes, n_tokens and over_limit (n_tokens > limit) of each row of docs (doc_id, text).

    path: a byte-level BPE file of the tokenizers library, present on every executor.
    """
    ship(docs.sparkSession)

    def count(batches):
        tokens = counter(path)
        for b in portions(batches):
            n = tokens(b.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("n_bytes"), pa.array(n)], ["doc_id", "n_bytes", "n_tokens"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    rows = docs.select("doc_id", "text", F.octet_length(F.coalesce("text", F.lit(""))).cast("long").alias("n_bytes"))
    return rows.mapInArrow(count, f"doc_id {kind}, n_bytes long, n_tokens long").withColumn("over_limit", F.col("n_tokens") > limit)
