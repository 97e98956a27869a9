"""Near duplicates by MinHash with tensored banding, each link confirmed on full shingle sets.

Two small collections of ROOT minhash groups (HALF minhashes each) stand for a text. The ROOT * ROOT tables of
the index are keyed by pairs, one group of either collection, so 2 * ROOT * HALF minhashes give as many tables
as ROOT * ROOT * 2 * HALF would without the tensoring. Texts of Jaccard similarity s meet in some table unless no
group of one collection agrees: with the defaults a pair at 0.85 is missed with a chance of about 5e-6.

Equal shingle sets are one class from the start and only one representative of each is indexed. In each bucket
all members are first compared with the smallest one; then, once components are known, those members that are
still in different components are compared with each other, but for pairs that can't be similar enough: only
shingles that another open text has too can be common to two texts, and their number bounds the similarity. So a
large group of near copies costs a number of comparisons in proportion to its size, and no link is left out.

Words are runs without ASCII white space, A-Z lower-cased. A text with fewer words than a shingle is one
shingle; a null, empty or blank one has none and is linked with nothing. Rows that share a doc_id are one
document: with different texts, what any of them links is linked. A null doc_id is linked with nothing.
Columns beyond doc_id and text are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, cut, mix, portions, ship, shingles, slices

ROOT, HALF = 10, 2
#: Ids up to this number are broadcast (8 MB); more are joined by a shuffle.
BROADCAST_IDS = 500_000
#: Pairs of one document that are confirmed in one part.
PART_PAIRS = 500


def _masks() -> tuple[np.ndarray, np.ndarray]:
    n = np.arange(1, 2 * ROOT * HALF + 1, dtype=np.uint64)
    return mix(n * np.uint64(0x9E3779B97F4A7C15)), mix(n + np.uint64(1 << 40)) | np.uint64(1)


def text_sets(texts: list[str | None], k: int) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    out: list[np.ndarray] = []
    for i, j in slices([t or "" for t in texts]):
        w = Words([t or "" for t in texts[i:j]])
        out += [np.unique(shingles(w.hash[w.first[x] : w.first[x + 1]], k)) for x in range(j - i)]
    return out


def _sign(batches, k: int):
    mask, odd = _masks()
    for b in portions(batches):
        sets = text_sets(b.column("text").to_pylist(), k)
        size = np.fromiter(map(len, sets), np.int64, len(sets))
        full = np.flatnonzero(size)
        d1, d2 = np.zeros(len(sets), np.uint64), np.zeros(len(sets), np.uint64)
        mins = np.zeros((len(sets), 2 * ROOT * HALF), np.uint64)
        if len(full):
            flat = np.concatenate([sets[i] for i in full])
            first = np.concatenate(([0], np.cumsum(size[full])[:-1]))
            d1[full] = np.add.reduceat(mix(flat + np.uint64(1)), first)
            d2[full] = np.add.reduceat(mix(flat ^ np.uint64(0x5DEECE66D)), first)
            for f in range(2 * ROOT * HALF):
                mins[full, f] = np.minimum.reduceat((flat ^ mask[f]) * odd[f], first)
        groups = np.zeros((len(sets), 2 * ROOT), np.uint64)
        for h in range(HALF):
            groups = mix(groups + mins[:, h::HALF])
        a, b2 = (pa.ListArray.from_arrays(pa.array(np.arange(0, len(sets) * ROOT + 1, ROOT), pa.int32()), pa.array(np.ascontiguousarray(x).view(np.int64).ravel())) for x in (groups[:, :ROOT], groups[:, ROOT:]))
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(size), pa.array(d1.view(np.int64)), pa.array(d2.view(np.int64)), a, b2], ["doc_id", "n_shingles", "d1", "d2", "a", "b"])


def _sets(batches, k: int):
    for b in portions(batches):
        sets = text_sets(b.column("text").to_pylist(), k)
        ends = np.concatenate(([0], np.cumsum([len(s) for s in sets])))
        flat = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat.view(np.int64)))], ["id", "items"])


def kind_of(docs: DataFrame) -> str:
    """The type of doc_id: any that has an order."""
    return docs.schema["doc_id"].dataType.simpleString()


def with_ids(docs: DataFrame, ids: DataFrame, how: str) -> DataFrame:
    """docs joined (left_semi or left_anti) with ids (id): by a broadcast if they are few enough, else by a shuffle."""
    few = ids.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    return docs.join(F.broadcast(ids) if few else ids, docs["doc_id"] == ids["id"], how)


def fetch_sets(docs: DataFrame, ids: DataFrame, k: int) -> DataFrame:
    """The shingle sets (id, items) of the documents in ids (id)."""
    rows = with_ids(docs.select("doc_id", "text"), ids, "left_semi")
    return cut(rows.mapInArrow(lambda it: _sets(it, k), f"id {kind_of(docs)}, items array<long>"))


def confirm(sets: DataFrame, pairs: DataFrame, percent: int) -> DataFrame:
    """The pairs (x, y) whose sets have 100 * intersection >= percent * union.

    An x of many pairs (the hub of a large cluster) is dealt over parts of about PART_PAIRS pairs, its set sent to each.
    """
    many = cut(pairs.groupBy("x").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > PART_PAIRS).select("x", F.ceil(F.col("n") / PART_PAIRS).cast("int").alias("parts")))
    few = many.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    parts = F.coalesce("parts", F.lit(1))
    dealt = pairs.join(F.broadcast(many) if few else many, "x", "left").select("x", "y", F.pmod(F.xxhash64("y"), parts).cast("int").alias("part"))
    left = sets.select(F.col("id").alias("x"), F.col("items").alias("p")).join(F.broadcast(many) if few else many, "x", "left")
    left = left.select("x", "p", F.explode(F.sequence(F.lit(0), parts - 1)).alias("part"))
    right = sets.select(F.col("id").alias("y"), F.col("items").alias("q"))
    n, m = F.size("p"), F.size("q")
    both = dealt.join(left, ["x", "part"]).join(right, "y").where(100 * F.least(n, m) >= percent * F.greatest(n, m))
    both = both.select("x", "y", (n + m).alias("total"), F.size(F.array_intersect("p", "q")).alias("common"))
    return cut(both.where(100 * F.col("common") >= percent * (F.col("total") - F.col("common"))).select("x", "y").distinct())


def components(links: DataFrame) -> DataFrame:
    """(node, root): the smallest node reachable, for each node of links (x, y), by alternating large and small stars."""

    def state(e: DataFrame):
        return e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("x", "y").cast("decimal(38,0)"))).first()

    edges = cut(links.select(F.greatest("x", "y").alias("x"), F.least("x", "y").alias("y")).where("x > y").distinct())
    before = state(edges)
    while True:
        both = edges.union(edges.select("y", "x"))
        least = both.groupBy("x").agg(F.min("y").alias("m")).select("x", F.least("x", "m").alias("m"))
        large = both.join(least, "x").where("y > x").select(F.col("y").alias("x"), F.col("m").alias("y")).where("x > y").distinct()
        large = cut(large.union(edges.join(least, "x").where("y = m").select("x", "y")).distinct())
        least = large.groupBy("x").agg(F.min("y").alias("m"))
        small = large.join(least, "x").select(F.col("y").alias("x"), F.col("m").alias("y")).where("x > y")
        edges = cut(small.union(least.select("x", F.col("m").alias("y"))).distinct())
        now = state(edges)
        if now == before:
            return edges.select(F.col("x").alias("node"), F.col("y").alias("root"))
        before = now


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = 85) -> DataFrame:
    """doc_id, n_shingles, component_id and kept (doc_id is its component's smallest) of each row of docs (doc_id, text).

    k: words in a shingle; percent: texts are linked if 100 * intersection >= percent * union of their sets.
    """
    ship(docs.sparkSession)
    docs = docs.select("doc_id", "text")
    signed = cut(docs.mapInArrow(lambda it: _sign(it, k), f"doc_id {kind_of(docs)}, n_shingles long, d1 long, d2 long, a array<long>, b array<long>"))
    first = F.min(F.struct("doc_id", "n_shingles", "a", "b")).alias("s")
    reps = cut(signed.where("n_shingles > 0 and doc_id is not null").groupBy("d1", "d2").agg(first).select("d1", "d2", F.col("s.doc_id").alias("rep"), F.col("s.n_shingles").alias("n"), "s.a", "s.b"))

    keys = F.flatten(F.transform("a", lambda x, i: F.transform("b", lambda y, j: F.xxhash64(x, y, i * 64 + j))))
    keyed = reps.select("rep", F.posexplode(keys).alias("t", "key"))
    hubs = keyed.groupBy("key").agg(F.min("rep").alias("hub"), F.count(F.lit(1)).alias("members")).where("members > 1")
    members = cut(keyed.join(hubs, "key").where("rep <> hub"))
    pairs = cut(members.select(F.col("hub").alias("x"), F.col("rep").alias("y")).distinct())
    sets = fetch_sets(docs, cut(pairs.select(F.explode(F.array("x", "y")).alias("id")).distinct()), k)
    links = confirm(sets, pairs, percent)
    roots = components(links)

    # members of a bucket that its smallest one did not bring together
    open_members = members.where("members > 2").join(roots.withColumnRenamed("node", "rep"), "rep", "left").select("key", "t", "rep", F.coalesce("root", "rep").alias("root"))
    apart = open_members.groupBy("key").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low < high").select("key")
    rest = cut(open_members.join(apart, "key"))
    # of their shingles, how many another one of them has too
    items = sets.join(rest.select(F.col("rep").alias("id")).distinct(), "id", "left_semi").select("id", F.explode("items").alias("item"))
    shared = items.groupBy("item").agg(F.count(F.lit(1)).alias("texts")).where("texts > 1").select("item")
    shared = items.join(shared, "item").groupBy("id").agg(F.count(F.lit(1)).alias("c")).withColumnRenamed("id", "rep")
    rest = rest.join(reps.select("rep", "n", "a", "b").join(shared, "rep").where(100 * F.col("c") >= percent * F.col("n")), "rep")
    rest = cut(rest)
    other = rest.select("key", *(F.col(c).alias(f"{c}_2") for c in ("rep", "root", "n", "c", "a", "b")))
    meets = lambda p, q: F.array_position(F.zip_with(p, q, lambda u, v: u == v), True) - 1
    once = F.col("t") == meets("a", "a_2") * ROOT + meets("b", "b_2")
    most = F.least("c", "c_2")
    possible = 100 * most >= percent * (F.col("n") + F.col("n_2") - most)
    more = cut(rest.join(other, "key").where((F.col("root") < F.col("root_2")) & possible & once).select(F.col("rep").alias("x"), F.col("rep_2").alias("y")).distinct())
    if not more.isEmpty():
        found = confirm(sets, more, percent)
        if not found.isEmpty():
            roots = components(links.union(found))

    places = reps.select("d1", "d2", "rep").join(roots.withColumnRenamed("node", "rep"), "rep", "left").select("d1", "d2", F.coalesce("root", "rep").alias("component"))
    rows = signed.select("doc_id", "n_shingles", "d1", "d2").join(places, ["d1", "d2"], "left")
    own = F.col("n_shingles") == 0
    return rows.select("doc_id", "n_shingles", F.when(own | F.col("doc_id").isNull(), F.col("doc_id")).otherwise(F.col("component")).alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
