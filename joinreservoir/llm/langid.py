"""Language identification by rank-order profiles.

A profile is the list of a language's RANKS most frequent character n-grams (1 to 3 characters, words padded by a
blank), learned from labelled texts. A text's own most frequent n-grams are ranked alike; its distance to a profile
is the sum over its n-grams of how far the ranks are apart, RANKS for an n-gram that the profile lacks. The nearest
profile wins; equal distances go to the smaller language name, equal counts to the smaller n-gram. The score is 1 -
distance / greatest possible distance.

Only letters count (lower case); everything else is a blank. An n-gram is known by its code points, so scripts don't
mix. Profiles are counted in Spark over whole texts; the driver holds RANKS n-grams a language.

A text that is null or has no letter is `und` with score 0; so is every text if nothing was learned. Rows that repeat
are predicted each (and count each in learning). Columns beyond doc_id, text and lang are ignored; lang is read for
learning only.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import portions, remainder, ship

RANKS = 300
#: Learning takes about this many labelled rows a language, whole (those whose hash is under a bound).
SAMPLE_ROWS = 400
#: More languages than this are refused: their profiles would be a large broadcast.
MOST_LANGUAGES = 10_000
#: Bits of a code point, and the code of a blank (smaller than any letter's).
BITS, BLANK = 21, 1


class Letters(dict):
    """For str.translate: a letter stays, everything else is a blank."""

    def __missing__(self, point: int) -> int:
        self[point] = point if chr(point).isalpha() else BLANK
        return self[point]


_LETTERS = Letters()


def gram_counts(text: str) -> tuple[np.ndarray, np.ndarray]:
    """The distinct n-grams of a text, ascending, and how often each occurs."""
    c = np.frombuffer(text.lower().translate(_LETTERS).encode("utf-32-le", "surrogatepass"), np.uint32)
    c = np.concatenate(([BLANK], c, [BLANK])).astype(np.int64)
    c = c[np.concatenate(([True], (c[1:] != BLANK) | (c[:-1] != BLANK)))]  # runs of blanks are one
    # the text's own alphabet in ascending order: n-grams of its places sort as those of code points
    points, c = np.unique(c, return_inverse=True)
    if len(points) == 1:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    blank = int(points[0] != BLANK)  # places count from 1, or from 0 with the blank
    c = c + 1 + blank
    width = int(c.max()).bit_length()
    one = c[c > 1]
    grams = np.concatenate((one, c[:-1] << width | c[1:], c[:-2] << 2 * width | c[1:-1] << width | c[2:]))
    if 3 * width <= 21 and len(grams) > 1 << (3 * width - 3):
        count = np.bincount(grams)
        grams = np.flatnonzero(count)
        count = count[grams]
    else:
        grams, count = np.unique(grams, return_counts=True)
    low = (1 << width) - 1
    parts = [grams >> 2 * width, grams >> width & low, grams & low]
    points = np.concatenate((np.zeros(1 + blank, np.int64), points))
    return points[parts[0]] << 2 * BITS | points[parts[1]] << BITS | points[parts[2]], count


def n_grams(text: str) -> np.ndarray:
    """The RANKS most frequent n-grams of a text, most frequent first."""
    grams, count = gram_counts(text)
    if len(grams) > 4 * RANKS:
        floor = np.partition(count, len(count) - RANKS)[len(count) - RANKS]
        grams, count = grams[count >= floor], count[count >= floor]
    return grams[np.lexsort((grams, -count))][:RANKS]


class Profiles:
    """profiles: for each language its n-grams, the most frequent first."""

    def __init__(self, profiles: dict[str, list[int]]):
        self.langs = sorted(profiles)
        self.known = np.unique(np.array([g for p in profiles.values() for g in p], np.int64))
        self.ranks = np.full((len(self.langs), len(self.known) + 1), RANKS, np.int64)
        for i, lang in enumerate(self.langs):
            self.ranks[i, np.searchsorted(self.known, np.array(profiles[lang], np.int64))] = np.arange(len(profiles[lang]))

    def __call__(self, text: str | None) -> tuple[str, float]:
        grams = n_grams(text) if text and self.langs else ()
        if not len(grams):
            return "und", 0.0
        at = np.searchsorted(self.known, grams)
        at[at == len(self.known)] = 0
        at = np.where(self.known[at] == grams, at, len(self.known))
        r = self.ranks[:, at]
        distance = np.where(r == RANKS, RANKS, np.abs(r - np.arange(len(grams)))).sum(axis=1)
        best = int(np.argmin(distance))
        return self.langs[best], float(1 - distance[best] / (RANKS * len(grams)))


def learn(docs: DataFrame, fold: int = 4, held_out: int = 2) -> Profiles:
    """Profiles from a bounded sample of each language's rows outside of the held-out fold (doc_id, text, lang)."""
    ship(docs.sparkSession)
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (remainder(F.col("doc_id"), fold) != held_out))
    size = rows.groupBy("lang").agg(F.count(F.lit(1)).alias("known"))
    if size.limit(MOST_LANGUAGES + 1).count() > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages")
    part = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) / F.lit(1 << 20)
    picked = rows.select("lang", "text", part.alias("part")).join(F.broadcast(size), "lang").where(F.col("part") * F.col("known") <= SAMPLE_ROWS)

    def count(batches):
        for b in portions(batches):
            for lang, text in zip(b.column("lang").to_pylist(), b.column("text").to_pylist(), strict=True):
                grams, n = gram_counts(text)
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(grams), pa.string()), pa.array(grams), pa.array(n.astype(np.int64))], ["lang", "gram", "n"])

    grams = picked.select("lang", "text").mapInArrow(count, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    best = grams.withColumn("place", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "gram"))).where(F.col("place") <= RANKS)
    profiles: dict[str, list[int]] = {}
    for r in best.select("lang", "gram", "place").orderBy("lang", "place").collect():  # RANKS rows a language
        profiles.setdefault(r["lang"], []).append(r["gram"])
    return Profiles(profiles)


def identify(docs: DataFrame, profiles: Profiles | None = None, fold: int = 4, held_out: int = 2) -> DataFrame:
    """doc_id, held_out, lang_pred and score of each row of docs (doc_id, text; lang too, if profiles are to be learned)."""
    spark = docs.sparkSession
    ship(spark)
    sent = spark.sparkContext.broadcast(learn(docs, fold, held_out) if profiles is None else profiles)

    def predict(batches):
        model = sent.value
        for b in portions(batches):
            out = [model(t) for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("held_out"), pa.array([x[0] for x in out], pa.string()), pa.array([x[1] for x in out], pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    rows = docs.select("doc_id", F.coalesce(remainder(F.col("doc_id"), fold) == held_out, F.lit(False)).alias("held_out"), "text")
    return rows.mapInArrow(predict, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, held_out boolean, lang_pred string, score double")
