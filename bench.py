"""Headline queries and update batches at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Series of WX, WY (batches of 50,000 lines at sf0.1, 5,000 of smaller tables) and WB d = 300 s (a tenth of that in
events, for the weight index alone: the band join is a nested loop there): the weight index with and without
foreign-key contraction (its look-ups inside the clock), and the symmetric join, which builds every new result. Each batch is followed by a request; a batch of deletes ends the series.
"""

from __future__ import annotations

import json
import os
import resource
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from joinreservoir import queries as library
from joinreservoir.operators import baseline
from joinreservoir.operators.blocks import Scratch
from joinreservoir.operators.fk_synopsis import FkSynopsis
from joinreservoir.operators.maintain import JoinSynopsis
from joinreservoir.operators.prefix import cut
from joinreservoir.plans import workloads as wl
from joinreservoir.plans.spec import QuerySpec, SynopsisSpec

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINE = ["wx_size", "wy_size", "wz_size", "wx_fk_size", "wy_fk_size", "wz_fk_size", "wb_d60_size", "wb_d300_size", "wb_d1800_size", "wb_d3600_size", "wi_size", "wz_at", "wb_d300_at", "wx_at", "op_join_band_count", "op_win_prefix_twolevel"]


#: Insert batches of each series: 1 unless more are asked for.
STEPS = int(os.environ.get("BENCH_STEPS", "1"))
SERIES = [(wl.WX, "lineitem", ["fk", "plain", "symmetric"]), (wl.WY, "lineitem", ["fk", "plain", "symmetric"]), (wl.wb(300), "events", ["plain"])]


def at(name: str):
    """Positions of a workload, without an oracle's full join."""
    return library.at_positions(wl.ALL[name], 1000)


def timed(f):
    t = time.time()
    out = f()
    return out, round(time.time() - t, 3)


def base_bytes(frames: dict, scratch: Scratch) -> int:
    """The size of the tables' columns that the query uses, each table once."""
    once = {id(df): df for df in frames.values()}
    return sum(scratch.bytes(scratch.cut(df)._written_at) for df in once.values())


def series(spark: SparkSession, w: wl.Workload, name: str, step: int, steps: int, arms: list[str]) -> tuple[dict, dict]:
    """Seconds of building, of each insert batch with a request behind it, and of a delete batch; sizes and counters.

    Batches of `step` rows of a table come in the order of a hash; then a fifth of the table's rows at first go.
    """
    seconds, counts = {}, {}
    spec = baseline.with_rids(w.spec(spark, SF))
    aliases = [a for a, (t, _, _) in w.aliases.items() if t == name]
    rows = spec.tables[aliases[0]]
    share = min(0.5 / steps, step / rows.count())
    hashed = lambda seed: F.pmod(F.xxhash64(F.lit(seed), "rid"), F.lit(1_000_000))
    new = [cut(rows.where((hashed(0) >= int(1e6 * i * share)) & (hashed(0) < int(1e6 * (i + 1) * share)))) for i in range(steps)]
    old = cut(rows.where(hashed(0) >= int(1e6 * steps * share)))
    gone = cut(old.where(hashed(1) < 200_000))
    first = QuerySpec({**spec.tables, **dict.fromkeys(aliases, old)}, spec.joins)
    m = SynopsisSpec("wor", m=10_000)
    for arm in arms:
        at = f"{w.name}_{arm}"
        if arm == "symmetric":
            s, seconds[f"{at}_build"] = timed(lambda: baseline.SymmetricJoin(first, 10_000))
            base, size = base_bytes(first.tables, s.scratch), s.index_bytes()
            apply, read, delete = (lambda b: s.insert(dict.fromkeys(aliases, b))), (lambda: s.sample.count()), (lambda: s.delete(dict.fromkeys(aliases, gone)))  # noqa: B023
        else:
            s, seconds[f"{at}_build"] = timed(lambda: FkSynopsis(first, w.fks, m) if arm == "fk" else JoinSynopsis(first, m))  # noqa: B023
            inner = s.synopsis if arm == "fk" else s
            base, size = base_bytes(first.tables, inner.scratch), inner.index.bytes()
            apply, read, delete = (lambda b: sum(s.apply(inserts=dict.fromkeys(aliases, b)).values())), (lambda: s.read().count()), (lambda: s.apply(deletes=dict.fromkeys(aliases, gone)))  # noqa: B023
        counts[at] = {"base_bytes": base, "index_bytes": size, "new_results": []}
        for i, b in enumerate(new):
            got, seconds[f"{at}_insert{i + 1}"] = timed(lambda: apply(b))  # noqa: B023
            _, seconds[f"{at}_request{i + 1}"] = timed(read)
            counts[at]["new_results"].append(got)
        _, seconds[f"{at}_delete"] = timed(delete)
        _, seconds[f"{at}_delete_request"] = timed(read)
        counts[at] |= {"rows_materialised": s.rows_materialised} if arm == "symmetric" else {k: inner.counters[k] for k in ("rows_materialised", "keys_touched", "vertices_touched", "rows_appended", "random_numbers", "redraws", "redraw_duplicates")}
    return seconds, counts


def main() -> None:
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g")).config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    all_queries, times, sizes = library.queries(), {}, {}
    for name in HEADLINE:
        run = at(name.removesuffix("_at")) if name.endswith("_at") else all_queries[name]
        rows, times[name] = timed(lambda run=run: run(spark, SF).collect())
        if name.endswith("_size"):
            sizes[name] = rows[0]["join_size"]
    step = 50_000 if os.path.basename(SF) == "sf0.1" else 5_000
    counts = {}
    for w, name, arms in SERIES:
        seconds, found = series(spark, w, name, step if name == "lineitem" else step // 10, STEPS, arms)
        times |= seconds
        counts |= found
    counts["peak_python_mb"] = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss // 1024
    print(json.dumps({"metric": "join_index_and_update_batches", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sizes": sizes, "counters": counts, "sf": os.path.basename(SF)}))


if __name__ == "__main__":
    main()
