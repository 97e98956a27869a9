"""Reservoirs over a stream of results of which only counts are known, by skips instead of a draw per result.

offer(n) tells that n further results have come and returns those to fetch as {slot or key: index in the stream}.
Indexes count from 0 over the whole stream; a later entry for a slot replaces the earlier one.
"""

from __future__ import annotations

import heapq
import math
import random

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Results that a task takes at a time of a Bernoulli sample.
RANGE = 20_000


class WithoutReplacement:
    """The first m results, then skips to the next one that replaces a random slot."""

    def __init__(self, m: int, seed: int, seen: int = 0):
        self.m, self.seen, self.random, self.draws = m, seen, random.Random(seed), 0
        self.next = None

    def skip(self, seen: int) -> int:
        """Results passed over after `seen` (at least m): P(skip >= s) is the product of (seen + i - m) / (seen + i)."""
        self.draws += 1
        u = 1 - self.random.random()
        if seen <= 40 * self.m:
            s, p = 0, (seen + 1 - self.m) / (seen + 1)
            while p >= u and p > 0:
                s += 1
                p *= (seen + s + 1 - self.m) / (seen + s + 1)
            return s
        # log P(skip >= s) by log-gammas; the smallest s with P(skip >= s + 1) < u is found by doubling and bisection
        base = math.lgamma(seen + 1) - math.lgamma(seen + 1 - self.m)
        log = lambda s: _ratio(seen + s, self.m) - _ratio(seen, self.m) if seen > 1e6 else math.lgamma(seen + 1 + s - self.m) - math.lgamma(seen + 1 + s) + base
        target, high = math.log(u), 1
        while log(high) >= target:
            high *= 2
        low = 0
        while low < high:
            mid = (low + high) // 2
            if log(mid + 1) >= target:
                low = mid + 1
            else:
                high = mid
        return low

    def offer(self, n: int) -> dict[int, int]:
        out: dict[int, int] = {}
        end = self.seen + n
        while self.seen < min(self.m, end):
            out[self.seen] = self.seen
            self.seen += 1
        if self.seen >= self.m and self.next is None and end > self.seen:
            self.next = self.seen + self.skip(self.seen)
        while self.next is not None and self.next < end:
            out[self.random.randrange(self.m)] = self.next
            self.draws += 1
            self.next = self.next + 1 + self.skip(self.next + 1)
        self.seen = max(self.seen, end)
        return out

    def shrink(self, size: int) -> None:
        """After deletions: so many results remain, and the slots were refilled from them."""
        self.seen, self.next = size, None


def _ratio(n: float, m: int) -> float:
    """log of (n-m)!/n! for large n, without the cancellation of two log-gammas."""
    a = n - m
    return (a + 0.5) * math.log1p(-m / n) - m * math.log(n) + m + (1 / a - 1 / n) / 12


class WithReplacement:
    """m independent reservoirs of one result each; P(a slot's next index > J + s) = J / (J + s)."""

    def __init__(self, m: int, seed: int, seen: int = 0):
        self.m, self.seen, self.random, self.draws = m, seen, random.Random(seed), 0
        self.heap: list[tuple[int, int]] = []

    def after(self, seen: int) -> int:
        """The index of a slot's next accepted result, given that it holds one of the first `seen`."""
        self.draws += 1
        u = self.random.getrandbits(128) + 1  # out of 2 ** 128: whole numbers stay exact however far the stream is
        return seen + seen * ((1 << 128) - u) // u

    def offer(self, n: int) -> dict[int, int]:
        out: dict[int, int] = {}
        if n <= 0:
            return out
        end = self.seen + n
        if self.seen == 0:
            out = dict.fromkeys(range(self.m), 0)
            self.heap = [(self.after(1), s) for s in range(self.m)]
            heapq.heapify(self.heap)
        elif not self.heap:
            self.heap = [(self.after(self.seen), s) for s in range(self.m)]
            heapq.heapify(self.heap)
        while self.heap[0][0] < end:
            at, slot = self.heap[0]
            out[slot] = at
            heapq.heapreplace(self.heap, (self.after(at + 1), slot))
        self.seen = end
        return out

    def shrink(self, size: int) -> None:
        self.seen, self.heap = size, []


class AliasTable:
    """Draws from a finite distribution with one uniform cell and one coin."""

    def __init__(self, weights: list[float]):
        n, total = len(weights), sum(weights)
        self.keep, self.other = [w * n / total for w in weights], list(range(n))
        low, high = [i for i, w in enumerate(self.keep) if w < 1], [i for i, w in enumerate(self.keep) if w >= 1]
        while low and high:
            a, b = low.pop(), high[-1]
            self.other[a] = b
            self.keep[b] -= 1 - self.keep[a]
            if self.keep[b] < 1:
                low.append(high.pop())

    def draw(self, r: random.Random) -> int:
        i = r.randrange(len(self.keep))
        return i if r.random() < self.keep[i] else self.other[i]


class Bernoulli:
    """Each result with probability p, by gaps from an alias table whose last cell stands for all longer gaps."""

    def __init__(self, p: float, seed: int, seen: int = 0, shared: tuple[AliasTable, int] | None = None):
        self.p, self.seen, self.random, self.draws = p, seen, random.Random(seed), 0
        if shared is None:
            self.cells = max(1, min(math.ceil(4 / p), 65_536))
            self.table = AliasTable([p * (1 - p) ** i for i in range(self.cells)] + [(1 - p) ** self.cells])
        else:
            self.table, self.cells = shared
        self.next = seen + self.gap()

    def gap(self) -> int:
        total = 0
        while True:
            self.draws += 1
            if (g := self.table.draw(self.random)) < self.cells:
                return total + g
            total += self.cells

    def offer(self, n: int) -> dict[int, int]:
        out: dict[int, int] = {}
        end = self.seen + n
        while self.next < end:
            out[self.next] = self.next
            self.next += 1 + self.gap()
        self.seen = end
        return out

    def frame(self, spark: SparkSession, n: int, kind: str = "long") -> DataFrame:
        """offer() without the driver: the indexes taken of the next n results, from 0, as (pos, l).

        Each task draws the gaps of a range of its own; results are taken independently, so ranges may start anew.
        """
        length = max(1, round(RANGE / self.p))
        seed, p, ranges = self.random.getrandbits(48), self.p, -(-n // length)
        shared = self.table, self.cells

        def draw(batches):
            for ids in batches:
                for i in ids["id"]:
                    r = Bernoulli(p, seed * 1_000_003 + int(i), int(i) * length, shared)
                    taken = r.offer(min(n, (int(i) + 1) * length) - int(i) * length)
                    yield pd.DataFrame({"pos": list(taken), "l": [str(x) for x in taken]}, columns=["pos", "l"]).astype({"pos": "int64", "l": "object"})

        found = spark.range(0, ranges, 1, max(1, min(ranges, spark.sparkContext.defaultParallelism * 4))).mapInPandas(draw, "pos long, l string")
        self.seen += n
        self.next = self.seen
        self.taken = round(n * p)
        self.draws += self.taken + ranges
        return found.withColumn("l", F.col("l").cast(kind))

    def shrink(self, size: int) -> None:
        self.seen, self.next = size, size + self.gap()


class PerItem:
    """The variant without skips: a random number for each result (without replacement, m slots), drawn in runs of CHUNK."""

    CHUNK = 1 << 21

    def __init__(self, m: int, seed: int, seen: int = 0):
        self.m, self.seen, self.random, self.draws = m, seen, np.random.default_rng(seed), 0

    def offer(self, n: int) -> dict[int, int]:
        end = self.seen + n
        out = {at: at for at in range(self.seen, min(self.m, end))}
        self.draws += n
        for low in range(max(self.seen, self.m), end, self.CHUNK):
            at = np.arange(low, min(low + self.CHUNK, end), dtype=np.int64)
            slots = self.random.integers(0, at + 1)
            hit = np.flatnonzero(slots < self.m)
            out.update(zip(slots[hit].tolist(), at[hit].tolist(), strict=True))  # in order: a later one replaces an earlier
        self.seen = end
        return out

    def shrink(self, size: int) -> None:
        self.seen = size


def reservoir(kind: str, m: int, p: float, seed: int, seen: int = 0, skips: bool = True):
    if kind == "wor":
        return WithoutReplacement(m, seed, seen) if skips else PerItem(m, seed, seen)
    return WithReplacement(m, seed, seen) if kind == "wr" else Bernoulli(p, seed, seen)
