"""Benchmark decontamination: SimHash of item-sized windows, a multi-index over Hamming blocks, exact verification.

Words are lower-cased and stripped of all but letters, digits and non-ASCII bytes. A feature is a shingle of SHINGLE
words, weighted by its count. The fingerprint of an item, and of every window of as many words in a text, is the sign
of the weighted sum of the features' hash bits. A text of fewer words than an item is one window, whole, for it.
Fingerprints are cut into BLOCKS blocks, each with a number of bits (LIMITS); two fingerprints that differ by more
than that in every block differ by more than RADIUS in all, so the index, which lists for each block and value the
items within the block's number of bits, gives every item within the radius. Candidates are verified by the weighted
similarity of their shingle multisets (sum of minima by sum of maxima). At a similarity of 0.8 about 15 % of the bits
differ, 9.7 of 64: 3 in 100,000 such windows lie outside of the radius and are missed; more similar ones hardly ever.

A window without a single shingle of an item has similarity 0 with it and can't be verified, so only pairs of a
window and an item that share one are looked up in the index: the work follows these pairs, not windows times items. Items of fewer words than a shingle are one shingle. Items
without words match nothing; null and empty texts match nothing; rows and items that repeat are searched each;
columns beyond doc_id, text and item_id, text are ignored. Items go to the executors in blocks of at most
BLOCK_ITEMS, one pass over the texts for each block; the driver holds one block at a time to send it.
"""

from __future__ import annotations

import uuid
from collections import Counter
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .common import Words, cut, portions, ship, shingles, slices
from .licenses import KEEP

SHINGLE, BITS, BLOCKS, RADIUS = 5, 64, 8, 20
#: Items that one pass over the texts takes; with their bound of bytes each, this bounds what is broadcast (64 MB).
BLOCK_ITEMS, BLOCK_BYTES = 20_000, 64 << 20

#: Bits by which two fingerprints may differ in a block to be candidates. If they differ by more in each, they differ by
#: the sum of (limit + 1) at least; that sum is RADIUS + 1.
LIMITS = [(RADIUS + 1 - BLOCKS + i) // BLOCKS for i in range(BLOCKS)]

_BYTES = np.arange(256, dtype=np.uint8)
_COUNT = np.unpackbits(_BYTES[:, None], axis=1).sum(axis=1).astype(np.uint8)


def signs(features: np.ndarray) -> np.ndarray:
    """The hash bits of features as +1 and -1 (one row of 64 a feature)."""
    return np.unpackbits(features.astype(">u8").view(np.uint8).reshape(len(features), 8), axis=1).astype(np.int32) * 2 - 1


def fingerprints(total: np.ndarray) -> np.ndarray:
    """Sums of signs (rows of 64) to 8 bytes each."""
    return np.packbits(total > 0, axis=1)


class Items:
    """Benchmark items by size, with the multi-index of each size's fingerprints."""

    def __init__(self, ids: list[int], texts: list[str | None]):
        w = Words([(t or "").lower() for t in texts], KEEP)
        self.ids = ids
        self.size = np.diff(w.first)
        self.features = [shingles(w.hash[w.first[i] : w.first[i + 1]], SHINGLE) for i in range(len(ids))]
        used = [i for i in range(len(ids)) if self.size[i]]
        # the shingles of items of each size that is a shingle's or shorter differ in width
        self.known: dict[int, np.ndarray] = {}
        for width in {min(SHINGLE, int(self.size[i])) for i in used}:
            self.known[width] = np.unique(np.concatenate([self.features[i] for i in used if min(SHINGLE, self.size[i]) == width]))
        self.print = np.zeros((len(ids), 8), np.uint8)
        for i in used:
            self.print[i] = fingerprints(signs(self.features[i]).sum(axis=0)[None])[0]
        # block, value: whether each item is within the block's limit
        apart = _COUNT[_BYTES[:, None] ^ _BYTES[None, :]]
        self.index = np.stack([(apart <= LIMITS[b])[:, self.print[:, b]] for b in range(BLOCKS)]) if ids else np.zeros((BLOCKS, 256, 0), bool)
        # which items have a shingle: for each width the known shingles in order, with the items of each
        self.owners: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for width, keys in self.known.items():
            pairs = np.unique(np.concatenate([np.stack((np.searchsorted(keys, np.unique(self.features[i])), np.full(len(np.unique(self.features[i])), i)), axis=1) for i in used if min(SHINGLE, self.size[i]) == width]), axis=0)
            self.owners[width] = np.searchsorted(pairs[:, 0], np.arange(len(keys) + 1)), pairs[:, 1]

    def candidates(self, prints: np.ndarray, items: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of pairs of a window's fingerprint and an item, the places of those that the index lists in some block and that
        are within the radius, and their distances."""
        listed = np.zeros(len(items), bool)
        for b in range(BLOCKS):
            listed |= self.index[b, prints[:, b], items]
        at = np.flatnonzero(listed)
        d = _COUNT[prints[at] ^ self.print[items[at]]].sum(axis=1)
        ok = d <= RADIUS
        return at[ok], d[ok]


def similarity(p: np.ndarray, q: np.ndarray) -> float:
    """Weighted Jaccard similarity of two multisets of shingles."""
    u, n = np.unique(p, return_counts=True)
    v, m = np.unique(q, return_counts=True)
    _, i, j = np.intersect1d(u, v, assume_unique=True, return_indices=True)
    common = int(np.minimum(n[i], m[j]).sum())
    return common / (len(p) + len(q) - common)


def search(words: np.ndarray, items: Items, least: float, hits: dict[int, tuple[np.ndarray, np.ndarray]], seen: Counter | None = None) -> list[tuple[int, int, int, int, float]]:
    """Item, first word, words, distance and similarity of the best verified window of each item in one text.

    hits: for each shingle width the places in `words` at which a known shingle begins, and its number. seen: counts the
    pairs of a window and an item, those within the radius, and those verified.
    """
    best: dict[int, tuple] = {}
    n = len(words)
    for width, (places, numbers) in hits.items():
        if not len(places):
            continue
        f = shingles(words, width)
        sums = np.concatenate((np.zeros((1, BITS), np.int32), np.cumsum(signs(f), axis=0, dtype=np.int32)))
        first, owner = items.owners[width]
        count = first[numbers + 1] - first[numbers]
        who = owner[np.repeat(first[numbers], count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)]
        where = np.repeat(places, count)
        order = np.lexsort((where, who))
        who, where = who[order], where[order]
        for g in np.split(np.arange(len(who)), np.flatnonzero(np.diff(who)) + 1):
            i, at = int(who[g[0]]), where[g]
            size = int(items.size[i])
            span = min(size, n)
            if (span - width + 1) / (size - width + 1) < least:  # too few shingles for the least similarity
                continue
            # the windows that hold one of these shingles whole
            mark = np.zeros(n + 2, np.int64)
            np.add.at(mark, np.maximum(at - (span - width), 0), 1)
            np.add.at(mark, np.minimum(at, n - span) + 1, -1)
            starts = np.flatnonzero(np.cumsum(mark)[: n - span + 1] > 0)
            prints = fingerprints(sums[starts + span - width + 1] - sums[starts])
            ok, distance = items.candidates(prints, np.full(len(starts), i))
            for a, d in zip(starts[ok].tolist(), distance.tolist(), strict=True):
                s = similarity(f[a : a + span - width + 1], items.features[i])
                if s >= least and (i not in best or (s, -a) > (best[i][4], -best[i][1])):
                    best[i] = (i, a, span, d, s)
            if seen is not None:
                seen.update(pairs=len(starts), within=len(ok), verified=i in best)
    return [best[i] for i in sorted(best)]


@lru_cache(maxsize=2)
def _items(_: str, broadcast) -> Items:
    return Items(*broadcast.value)


def item_blocks(benchmark: DataFrame):
    """The items (ids, texts) in blocks of bounded size, fetched block by block."""
    ids, texts, size = [], [], 0
    for r in benchmark.select("item_id", "text").where("item_id is not null and text is not null").orderBy("item_id").toLocalIterator():
        if ids and (len(ids) >= BLOCK_ITEMS or size + len(r["text"]) > BLOCK_BYTES):
            yield ids, texts
            ids, texts, size = [], [], 0
        ids.append(r["item_id"])
        texts.append(r["text"])
        size += len(r["text"])
    if ids:
        yield ids, texts


def contaminated(docs: DataFrame, benchmark: DataFrame, least: float = 0.8) -> DataFrame:
    """doc_id, item_id, first_word, n_words, distance, similarity: a row for each document and item that it holds."""
    spark = docs.sparkSession
    ship(spark)
    kind, item_kind = (d.schema[c].dataType.simpleString() for d, c in ((docs, "doc_id"), (benchmark, "item_id")))
    schema = f"doc_id {kind}, item_id {item_kind}, first_word long, n_words long, distance int, similarity double"
    item_type = to_arrow_type(benchmark.schema["item_id"].dataType)
    parts = []
    for block in item_blocks(benchmark):
        sent, token = spark.sparkContext.broadcast(block), uuid.uuid4().hex

        def find(batches, sent=sent, token=token):
            items = _items(token, sent)
            for b in portions(batches):
                texts = [(t or "").lower() for t in b.column("text").to_pylist()]
                rows, found = [], []
                for lo, hi in slices(texts):
                    w = Words(texts[lo:hi], KEEP)
                    known: dict[int, tuple[np.ndarray, np.ndarray]] = {}
                    for width, keys in items.known.items():
                        h = shingles(w.hash, width) if len(w.hash) >= width else np.zeros(0, np.uint64)
                        at = np.searchsorted(keys, h)
                        at[at == len(keys)] = 0
                        p = np.flatnonzero(keys[at] == h)
                        p = p[w.doc[p] == w.doc[p + width - 1]] if len(p) else p
                        known[width] = p, at[p]
                    for x in np.unique(np.concatenate([w.doc[p] for p, _ in known.values()])).tolist() if known else []:
                        a, z = w.first[x], w.first[x + 1]
                        parts_of = {k: slice(*np.searchsorted(p, (a, z))) for k, (p, _) in known.items()}
                        for f in search(w.hash[a:z], items, least, {k: (known[k][0][c] - a, known[k][1][c]) for k, c in parts_of.items()}):
                            rows.append(lo + x)
                            found.append(f)
                yield pa.RecordBatch.from_arrays(
                    [b.column("doc_id").take(pa.array(rows, pa.int64())), pa.array([items.ids[f[0]] for f in found], item_type), pa.array([f[1] for f in found], pa.int64()), pa.array([f[2] for f in found], pa.int64()), pa.array([f[3] for f in found], pa.int32()), pa.array([f[4] for f in found], pa.float64())],
                    ["doc_id", "item_id", "first_word", "n_words", "distance", "similarity"],
                )

        parts.append(docs.select("doc_id", "text").mapInArrow(find, schema))
    if not parts:
        return spark.createDataFrame([], schema)
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


def clean(docs: DataFrame, benchmark: DataFrame, least: float = 0.8) -> DataFrame:
    """The rows of docs that hold no benchmark item. A null doc_id is kept."""
    from .neardup import with_ids

    return with_ids(docs, cut(contaminated(docs, benchmark, least).select(F.col("doc_id").alias("id")).distinct()), "left_anti")
