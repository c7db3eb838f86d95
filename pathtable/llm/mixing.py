"""Mixing sources to target weights by systematic sampling (native: DataFrame functions only).

Each source gets a target amount of words; a document's expected copies are target / source size. Within a source
the expected copies are summed along a fixed order, one offset is added, and a document is emitted once for each whole
number that its stretch of the running sum crosses. The running sum is built in two levels (blocks, then rows), so no
task ever holds a source.

Defined cases: null text has size 0; a null source is a source of its own, last in order; an empty table gives an empty
table; repeated rows are rows of their own; a source of size 0 is never taken. Reruns give the same copies.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pathtable.llm.common import fresh, words

#: Blocks of a source: eight size classes an octave, each dealt to this many salts.
SALTS = 256
#: The share of all sizes that the mix has, the weights in source order, and the most copies of a source.
SHARE, WEIGHTS, MOST = 1.5, (3, 1, 2), 2
SEED = "mix"


def word_count(text: Column) -> Column:
    return F.when(text.isNull(), F.lit(0)).otherwise(F.size(words(text))).cast("long")


def source_targets(sizes: DataFrame) -> DataFrame:
    """(source, source_size) -> also target. Filling the weighted shares up to their caps in closed form.

    Sources are ranked by cap / weight; the level is the first one that lies under the cap of its own rank,
    which is the highest of those that do.
    The rows are one a source, so the single ordered pass is over a summary.
    """
    order = Window.orderBy(F.col("source").asc_nulls_last())
    ranked = sizes.withColumn("rn", F.row_number().over(order))
    pick = F.when(F.col("rn") % 3 == 1, WEIGHTS[0]).when(F.col("rn") % 3 == 2, WEIGHTS[1]).otherwise(WEIGHTS[2])
    ranked = ranked.withColumn("weight", pick.cast("long")).withColumn("cap", F.col("source_size") * MOST)
    by = Window.orderBy((F.col("cap") / F.col("weight")).asc(), F.col("rn").asc())
    lvl = ranked.select(
        "*",
        F.coalesce(F.sum("cap").over(by.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"),
        F.sum("weight").over(by.rowsBetween(0, Window.unboundedFollowing)).alias("left"),
        F.sum("source_size").over(Window.partitionBy()).alias("total"),
    ).withColumn("level", (F.col("total") * F.lit(SHARE) - F.col("before")) / F.col("left"))
    lvl = lvl.withColumn("level", F.max(F.when(F.col("level") <= F.col("cap") / F.col("weight"), F.col("level"))).over(Window.partitionBy()))
    return lvl.select("source", "source_size", F.least(F.col("cap").cast("double"), F.col("level") * F.col("weight")).alias("target"))


def systematic(docs: DataFrame, size: str, source: str = "source", id_col: str = "doc_id") -> DataFrame:
    """docs with source_size, target and copies appended (under fresh names if docs has such columns).

    size names a long column of docs. Returns (frame, names of the three columns).
    """
    skey, bucket, salt = fresh(docs, "mix_source", "mix_bucket", "mix_salt")
    n_size, n_target, n_copies, n_off = fresh(docs, "source_size", "target", "copies", "mix_before")
    d = (
        docs.withColumn(skey, F.coalesce(F.concat(F.lit("s"), F.col(source).cast("string")), F.lit("n")))
        .withColumn(bucket, F.expr(f"cast(length(bin(`{size}`)) * 8 + (shiftright(`{size}`, greatest(length(bin(`{size}`)) - 4, 0)) & 7) as int)"))
        .withColumn(salt, F.expr(f"cast(shiftright((pmod(coalesce(cast(`{id_col}` as bigint), 0), 65536) * 40503) % 65536, 8) as int)"))
    )
    blocks = d.groupBy(F.col(skey).alias("k"), F.col(bucket).alias("b"), F.col(salt).alias("s")).agg(F.count(F.lit(1)).alias("n"), F.sum(size).alias("words"))
    sums = blocks.groupBy("k").agg(F.sum("words").alias("source_size"))
    named = sums.withColumn("source", F.when(F.col("k") != "n", F.expr("substring(k, 2)")))
    targets = source_targets(named.select("source", "source_size")).withColumn("k", F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("n")))
    along = Window.partitionBy("k").orderBy("b", "s").rowsBetween(Window.unboundedPreceding, -1)
    blocks = blocks.join(targets.drop("source"), "k").select(
        F.col("k").alias(skey), F.col("b").alias(bucket), F.col("s").alias(salt), F.col("source_size").alias(n_size), F.col("target").alias(n_target), F.coalesce(F.sum("n").over(along), F.lit(0)).alias(n_off)
    )
    others = [c for c in docs.columns if c not in (size, id_col)]
    within = Window.partitionBy(skey, bucket, salt).orderBy(F.col(size), F.col(id_col), *[F.col(f"`{c}`") for c in others if dict(docs.dtypes)[c] in ("string", "bigint", "int")])
    rank = F.row_number().over(within) + F.col(n_off)
    rate = F.when(F.col(n_size) > 0, F.col(n_target) / F.col(n_size)).otherwise(F.lit(0.0))
    offset = F.conv(F.substring(F.md5(F.concat(F.lit(f"{SEED}|"), F.col(skey)).cast("binary")), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)
    upto, before = F.floor(rank * rate + offset), F.floor((rank - 1) * rate + offset)
    out = d.join(blocks, [skey, bucket, salt]).withColumn(n_copies, F.least(upto - before, F.lit(MOST)).cast("long"))
    return out.select(*[F.col(f"`{c}`") for c in docs.columns], n_size, n_target, n_copies), (n_size, n_target, n_copies)


def mix_report(docs: DataFrame) -> DataFrame:
    """doc_id, size, source_size, target, taken for each row of docs."""
    d = docs.select(F.col("doc_id"), F.col("source"), word_count(F.col("text")).alias("size"))
    out, (s, t, c) = systematic(d, "size")
    return out.select("doc_id", "size", F.col(s).alias("source_size"), F.col(t).alias("target"), (F.col(c) * F.col("size")).alias("taken"))


def mix(docs: DataFrame) -> DataFrame:
    """The mixed rows: each row of docs as often as it is taken, with the columns of docs."""
    (size,) = fresh(docs, "mix_size")
    out, (_, _, c) = systematic(docs.withColumn(size, word_count(F.col("text"))), size)
    (again,) = fresh(out, "mix_again")
    return out.where(F.col(c) > 0).withColumn(again, F.explode(F.expr(f"sequence(1, cast({c} as int))"))).select(*[F.col(f"`{x}`") for x in docs.columns])


def oracle(docs: str = "documents", columns: str | None = None) -> str:
    """DuckDB SQL of mix_report, or of the mixed rows with the columns named."""
    return f"""
    WITH sized AS (SELECT row_number() OVER () AS rid, *, CASE WHEN text IS NULL THEN 0 ELSE len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')) END::BIGINT AS mix_size FROM {docs}),
    keyed AS (SELECT *, length(bin(mix_size)) * 8 + ((mix_size >> greatest(length(bin(mix_size)) - 4, 0)) & 7) AS b, (((coalesce(doc_id, 0) % 65536 + 65536) % 65536) * 40503 % 65536) >> 8 AS s FROM sized),
    src AS (SELECT source, sum(mix_size)::BIGINT AS source_size FROM keyed GROUP BY source),
    ranked AS (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) AS rn FROM src),
    weighed AS (SELECT *, CASE rn % 3 WHEN 1 THEN 3 WHEN 2 THEN 1 ELSE 2 END AS weight, 2 * source_size AS cap FROM ranked),
    levels AS (SELECT *, (sum(source_size) OVER () * 1.5::DOUBLE - coalesce(sum(cap) OVER (ORDER BY cap::DOUBLE / weight, rn ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) / sum(weight) OVER (ORDER BY cap::DOUBLE / weight, rn ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS lv FROM weighed),
    targets AS (SELECT source, source_size, least(cap::DOUBLE, (SELECT max(lv) FROM levels WHERE lv <= cap::DOUBLE / weight) * weight) AS target FROM levels),
    placed AS (SELECT k.*, t.source_size, t.target, row_number() OVER (PARTITION BY k.source ORDER BY b, s, mix_size, doc_id NULLS FIRST, rid) AS rank,
        ('0x' || substr(md5('mix|' || coalesce('s' || k.source, 'n')), 1, 8))::BIGINT / 4294967296.0::DOUBLE AS u FROM keyed k JOIN targets t ON k.source IS NOT DISTINCT FROM t.source),
    taken AS (SELECT *, least(2, floor(rank * (CASE WHEN source_size > 0 THEN target / source_size ELSE 0 END) + u) - floor((rank - 1) * (CASE WHEN source_size > 0 THEN target / source_size ELSE 0 END) + u))::BIGINT AS copies FROM placed)
    """ + (f"SELECT {columns} FROM taken, unnest(range(copies)) AS g(i)" if columns else "SELECT doc_id, mix_size AS size, source_size, target, copies * mix_size AS taken FROM taken")
