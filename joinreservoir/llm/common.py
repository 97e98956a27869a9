"""What the operators share: tables, lineage cuts, shipping of this package, and words as numpy arrays."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

import numpy as np
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: What separates words in every contract here (ASCII white space).
SPACE = r"[\x20\x09-\x0D]+"
MIX = np.uint64(0x9E3779B97F4A7C15)


def ship(spark: SparkSession) -> None:
    """Give the executors this package, once for each Spark context."""
    sc = spark.sparkContext
    if getattr(sc, "_joinreservoir_shipped", False):
        return
    root = Path(__file__).resolve().parents[2]
    name = os.path.join(tempfile.mkdtemp(), "joinreservoir_llm.zip")
    with zipfile.ZipFile(name, "w") as z:
        for p in sorted((root / "joinreservoir").rglob("*.py")):
            z.write(p, p.relative_to(root))
    sc.addPyFile(name)
    sc._joinreservoir_shipped = True


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only a local session may do without one."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None:
            if not sc.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            folder = tempfile.mkdtemp(prefix="checkpoint")
        sc.setCheckpointDir(folder)
    return sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Write df to the cluster's shared checkpoint folder and go on from there."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def shuffle_parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def remainder(doc_id, n: int):
    """crc32 of doc_id as text, modulo n: the folds of the held-out contracts."""
    return F.crc32(doc_id.cast("string").cast("binary")) % n


def slices(texts: list[str], size: int = 1 << 20):
    """Runs of neighbouring texts, each of about size characters, as (first, last) positions."""
    i = 0
    while i < len(texts):
        j, n = i, 0
        while j < len(texts) and (j == i or n + len(texts[j]) <= size):
            n += len(texts[j])
            j += 1
        yield i, j
        i = j


def portions(batches, size: int = 1 << 19, column: str = "text"):
    """Record batches cut so that each has about size bytes of text, or one row: what a worker holds at once is bounded."""
    for b in batches:
        n = np.asarray(pc.fill_null(pc.binary_length(b.column(column)), 0).to_numpy(zero_copy_only=False), np.int64)
        end = np.cumsum(n)
        i = 0
        while i < len(n):
            j = max(i + 1, int(np.searchsorted(end, end[i] - n[i] + size, side="right")))
            yield b.slice(i, j - i)
            i = j


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit numbers (multiply and shift rounds)."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[[0x20, 9, 10, 11, 12, 13]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_POWERS = np.cumprod(np.full(1 << 12, MIX | np.uint64(1), np.uint64))


class Words:
    """The words of several texts: 64-bit hash, the text each is of, and its byte place in the joined bytes.

    Words are maximal runs without ASCII white space; A-Z count as a-z. `keep` (256 booleans) names the bytes
    that count in a hash; a run without any of them is no word then.
    """

    def __init__(self, texts: list[str], keep: np.ndarray | None = None):
        raw = [t.encode("utf-8", "surrogatepass") for t in texts]
        data = np.frombuffer(b" ".join(raw) + b" ", np.uint8)
        sizes = np.fromiter(map(len, raw), np.int64, len(raw))
        self.base = np.concatenate(([0], np.cumsum(sizes + 1)))
        inside = ~_IS_SPACE[data]
        step = np.flatnonzero(inside[1:] != inside[:-1]) + 1
        edge = np.concatenate(([0], step)) if inside[0] else step
        start, end = edge[::2], edge[1::2]
        self.bytes = _LOWER[data]
        mark = np.zeros(len(data), np.int64)
        mark[start] = start
        word_at = np.maximum.accumulate(mark)
        if keep is None:
            use, offset = inside, np.arange(len(data)) - word_at
        else:
            use = keep[self.bytes] & inside
            count = np.cumsum(use)
            offset = count - 1 - (count - use)[word_at]
        offset[~use] = 0
        value = (self.bytes.astype(np.uint64) + np.uint64(1)) * _power(offset)
        value[~use] = 0
        h = np.add.reduceat(value, start) if len(start) else np.zeros(0, np.uint64)
        if keep is not None and len(start):
            full = np.add.reduceat(use.astype(np.int64), start) > 0
            h, start, end = h[full], start[full], end[full]
        self.hash, self.start, self.end = mix(h), start, end
        self.doc = np.searchsorted(self.base, start, side="right") - 1
        self.first = np.searchsorted(self.doc, np.arange(len(texts) + 1))


def _power(offset: np.ndarray) -> np.ndarray:
    most = int(offset.max()) if offset.size else 0
    powers = _POWERS if most < len(_POWERS) else np.cumprod(np.full(most + 1, MIX | np.uint64(1), np.uint64))
    return powers[offset]


def shingles(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of the k-word windows over one text's word hashes; a shorter text is one shingle, none without words."""
    if len(words) == 0:
        return words
    k = min(k, len(words))
    n = len(words) - k + 1
    h = np.zeros(n, np.uint64)
    for i in range(k):
        h = mix(h * MIX + words[i : n + i])
    return h
