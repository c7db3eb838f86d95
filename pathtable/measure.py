"""Measures: times, the two rebuild cost formulas, gains and wins, order and duplicate checks, plan shapes."""

from __future__ import annotations

import math
import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pathtable.operators import layout
from pathtable.operators.engine import Engine
from pathtable.operators.structural import containers, join, lengths
from pathtable.sources.store import Store

#: Rows of a block and entries of an index node in the cost formulas.
PER_BLOCK, FANOUT = 100, 200


def seconds(fn: Callable[[], DataFrame], repeats: int = 4, warm: bool = True) -> float:
    """Mean seconds to produce all rows. warm: an untimed run first; cold: caches of the session are cleared before each."""
    run = lambda: fn().write.format("noop").mode("overwrite").save()
    if warm:
        run()
    out = []
    for _ in range(repeats):
        if not warm:
            fn().sparkSession.catalog.clearCache()
        t = time.perf_counter()
        run()
        out.append(time.perf_counter() - t)
    return statistics.mean(out)


def first_row_seconds(df: DataFrame) -> float:
    t = time.perf_counter()
    next(df.toLocalIterator(), None)
    return time.perf_counter() - t


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def shape(df: DataFrame) -> dict[str, int]:
    """How many joins, shuffles, sorts, aggregates and nested loops the physical plan has."""
    import re

    t = plan_text(df)
    return {k: len(re.findall(p, t)) for k, p in (("joins", r"\w+Join(?=[ \[])"), ("nested_loops", "BroadcastNestedLoopJoin|CartesianProduct"), ("shuffles", "Exchange (?:hash|range|Single)"), ("sorts", r"(?<!\w)Sort \["), ("distincts", "HashAggregate|SortAggregate"))}


def blocking(df: DataFrame) -> int:
    s = shape(df)
    return s["shuffles"] + s["sorts"]


def height(n_rows: int, per_block: int = PER_BLOCK, fanout: int = FANOUT) -> int:
    """Levels of an index over so many rows, leaves included."""
    leaves = max(1, math.ceil(n_rows / per_block))
    return 1 + math.ceil(math.log(leaves, fanout) - 1e-12) if leaves > 1 else 1


def rebuild_cost(engine: Engine, path: str, per_block: int = PER_BLOCK, fanout: int = FANOUT) -> DataFrame:
    """For each target: rows, basic_blocks, sort_term, basic and hybrid costs.

    basic looks its range up in every element table that can hold a descendant: heights plus leaf blocks, and sorts what
    it found. hybrid looks it up once in the global relation.
    """
    cat, store = engine.cat, engine.store
    targets = engine.select(path)
    pairs = {(a, d) for a in targets.ids for d in cat.below(a)}
    tags = sorted({cat.rows[d].tag for _, d in pairs})
    own = {t: sum(r.n_rows for r in cat.rows.values() if r.tag == t) for t in tags}
    heights = sum(height(n, per_block, fanout) for n in own.values())
    total = sum(r.n_rows for r in cat.rows.values())
    lens = lengths(cat, pairs)
    t = targets.df.select(F.col("ord").alias("target"))
    ids = [d for _, d in pairs] or [-1]
    inside = lambda d: t.join(containers(d.where(F.col("path_id").isin(ids)), lens, "_up"), F.col("target") == F.col("_up"))
    per_table = layout.block_map(store.nodes.select("ord", "path_id", "tag"), per_block, "tag")
    whole = layout.block_map(store.nodes.select("ord", "path_id"), per_block)
    b = inside(per_table).groupBy("target", "tag").agg(F.count(F.lit(1)).alias("n"), (F.max("block") - F.min("block") + 1).alias("blocks")).groupBy("target").agg(F.sum("n").alias("rows"), F.sum("blocks").alias("leaf_basic"))
    h = inside(whole).groupBy("target").agg((F.max("block") - F.min("block") + 1).alias("leaf_hybrid"))
    out = b.join(h, "target")
    sort = F.col("rows") * F.log2(F.greatest(F.col("rows"), F.lit(1)))
    return out.select("target", "rows", (F.lit(heights) + F.col("leaf_basic")).alias("basic_blocks"), sort.alias("sort_term"), (F.lit(height(total, per_block, fanout)) + F.col("leaf_hybrid")).alias("hybrid_blocks"))


def sorted_unique(df: DataFrame) -> dict[str, bool]:
    """Is each partition in key order, and is no key there twice?"""
    w = Window.partitionBy("_p").orderBy("_i")
    d = df.select("ord", F.spark_partition_id().alias("_p"), F.monotonically_increasing_id().alias("_i"))
    bad = d.withColumn("_b", F.lag("ord").over(w)).where(F.col("_b") > F.col("ord")).count()
    n = d.agg(F.count(F.lit(1)), F.countDistinct("ord")).first()
    return {"sorted": bad == 0, "distinct": n[0] == n[1]}


def cardinalities(store: Store, anc: str, desc: str, algo: str = "prefix_hash") -> dict[str, int]:
    """Sizes of a structural join's inputs and of its result, seen in the one pass that makes it."""
    from pyspark.sql import Observation

    a, d = store.catalog.ids(lambda r: r.tag == anc), store.catalog.ids(lambda r: r.tag == desc)
    seen = [Observation(n) for n in ("anc", "desc", "pairs")]
    n = F.count(F.lit(1)).alias("n")
    left, right = store.at(a).observe(seen[0], n), store.at(d).observe(seen[1], n)
    join(left, right, store.catalog, a, d, algo).observe(seen[2], n).write.format("noop").mode("overwrite").save()
    return {k: o.get["n"] for k, o in zip(("anc", "desc", "pairs"), seen, strict=True)}


def gain(slow: float, fast: float) -> float:
    """Relative difference in percent: how much longer the slower takes."""
    return 100 * (slow - fast) / fast


def scoreboard(times: dict[str, dict[str, float | None]], a: str, b: str) -> dict:
    """times[query][method]; None marks a query that a method does not support."""
    both = [q for q, t in times.items() if t.get(a) is not None and t.get(b) is not None]
    wins = [gain(times[q][b], times[q][a]) for q in both if times[q][a] < times[q][b]]
    losses = [gain(times[q][a], times[q][b]) for q in both if times[q][a] >= times[q][b]]
    med = lambda x: statistics.median(x) if x else None
    return {"queries": len(times), "ran_both": len(both), "wins": len(wins), "median_win": med(wins), "losses": len(losses), "median_loss": med(losses)}
