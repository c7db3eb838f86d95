"""Operators around path queries: aggregates by ancestor, rollups, top rows, ordinals, nearest preceding nodes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pathtable.functions import dewey
from pathtable.operators.engine import Engine
from pathtable.operators.structural import by_path, containers, lengths


def with_ancestor(engine: Engine, path: str, anc: str) -> DataFrame:
    """Result nodes with the key of their ancestor of a tag (up)."""
    r = engine.select(path)
    cat = engine.cat
    pairs = {(a, d) for d in r.ids for a in cat.ancestors(d) if cat.rows[a].tag == anc}
    return containers(r.df, lengths(cat, pairs), "up")


def group_by_ancestor(engine: Engine, path: str, anc: str, *aggs: Column) -> DataFrame:
    """Aggregates of result nodes for each ancestor of a tag: one shuffle on the truncated key, with partial sums before it."""
    g = with_ancestor(engine, path, anc).groupBy("up").agg(*aggs)
    a = engine.store.el(anc).select("ord", F.element_at("attrs", "id").cast("long").alias("id"))
    return g.join(a, F.col("up") == F.col("ord")).drop("up", "ord")


def sibling_ordinal(engine: Engine, path: str) -> DataFrame:
    """Result nodes with their place among the results below one parent."""
    cat = engine.cat
    r = engine.select(path)
    keyed = containers(r.df, {d: [cat.rows[cat.parent(d)].key_len] for d in r.ids}, "up")
    return keyed.withColumn("ordinal", F.row_number().over(Window.partitionBy("up").orderBy("ord")))


def top_per(engine: Engine, path: str, anc: str, k: int, by: Column) -> DataFrame:
    d = with_ancestor(engine, path, anc)
    w = Window.partitionBy("up").orderBy(by.desc(), F.col("ord"))
    return d.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)


def nearest_preceding(context: DataFrame, candidates: DataFrame, group_len: int) -> DataFrame:
    """(ord, prev): for each context the closest candidate before it under the same ancestor at a key length."""
    both = context.select("ord", F.lit(1).alias("is_ctx")).union(candidates.select("ord", F.lit(0)))
    w = Window.partitionBy(dewey.trunc(F.col("ord"), group_len)).orderBy("ord", "is_ctx").rowsBetween(Window.unboundedPreceding, -1)
    prev = F.last(F.when(F.col("is_ctx") == 0, F.col("ord")), ignorenulls=True).over(w)
    return both.withColumn("prev", prev).where("is_ctx = 1").select("ord", "prev")


def levels(engine: Engine, path: str, tags: tuple[str, ...], how: str, *aggs: Column) -> DataFrame:
    """Aggregates of result nodes by the keys of several ancestors at once: how is rollup, cube or sets (each ancestor alone).
    Columns: <tag>_key (null where a level is summed over) and level (grouping id)."""
    cat = engine.cat
    r = engine.select(path)
    d = r.df
    for tag in tags:
        up = {i: next((cat.rows[a].key_len for a in cat.ancestors(i) if cat.rows[a].tag == tag), 0) for i in r.ids}
        d = d.withColumn(f"{tag}_key", dewey.trunc(F.col("ord"), by_path(up)))
    keys = [F.col(f"{t}_key") for t in tags]
    level = F.grouping_id().alias("level")
    if how == "sets":
        return d.groupingSets([[k] for k in keys], *keys).agg(*aggs, level)
    return (d.rollup(*keys) if how == "rollup" else d.cube(*keys)).agg(*aggs, level)


def ordered_text(engine: Engine, path: str, anc: str, separator: str = "\n") -> DataFrame:
    """(up, text): the texts of result nodes below each ancestor in document order, as one string."""
    d = with_ancestor(engine, path, anc)
    return d.groupBy("up").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("ord", "text"))), lambda x: x["text"]), separator).alias("text"))


def outer_pairs(engine: Engine, anc: str, desc: str) -> DataFrame:
    """(ord, n): every node of a tag with the number of nodes of another below it, none included."""
    cat, store = engine.cat, engine.store
    a, d = cat.ids(lambda r: r.tag == anc), cat.ids(lambda r: r.tag == desc)
    below = containers(store.narrow({y for _, y in cat.pairs(a, d)}), lengths(cat, cat.pairs(a, d)), "up").groupBy("up").agg(F.count(F.lit(1)).alias("n"))
    return store.at(a).join(below, F.col("ord") == F.col("up"), "left").select("ord", "attrs", F.coalesce("n", F.lit(0)).alias("n"))


def neighbours(engine: Engine, path: str) -> DataFrame:
    """(id, before, after, half): of each result node the ids of the siblings beside it, and its half of them."""
    cat = engine.cat
    r = engine.select(path)
    d = containers(r.df, {x: [cat.rows[cat.parent(x)].key_len] for x in r.ids}, "up").withColumn("id", F.element_at("attrs", "id").cast("long"))
    w = Window.partitionBy("up").orderBy("ord")
    return d.select("id", F.lag("id").over(w).alias("before"), F.lead("id").over(w).alias("after"), F.ntile(2).over(w).cast("long").alias("half"))
