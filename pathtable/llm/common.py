"""Helpers that the text operators share. Words are maximal runs of anything but the six ASCII blanks."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Column names that df does not have yet, one for each name asked for (case is ignored)."""
    taken, out = {c.lower() for c in df.columns}, []
    for n in names:
        while n.lower() in taken:
            n += "_"
        taken.add(n.lower())
        out.append(n)
    return out


def words(text: Column) -> Column:
    """The words of a text as an array; null has none."""
    return F.array_remove(pieces(text), "")


def pieces(text: Column) -> Column:
    """A text cut at every single blank, so that blanks beside each other leave empty items. One plain character as the
    place to cut needs no regular expression, the other blanks become that character first."""
    return F.split(F.regexp_replace(F.coalesce(text, F.lit("")), r"[\x09-\x0D]", " "), " ")


def crc_mod(col: Column, m: int) -> Column:
    """crc32 of a value's text form, modulo m; null counts as the empty text."""
    return F.crc32(F.coalesce(col.cast("string"), F.lit("")).cast("binary")) % F.lit(m)


@contextmanager
def setting(spark: SparkSession, name: str, value: str) -> Iterator[None]:
    """A setting of the session's queries that holds for a while."""
    was = spark.conf.get(name, None)
    spark.conf.set(name, value)
    try:
        yield
    finally:
        spark.conf.unset(name) if was is None else spark.conf.set(name, was)


def durable(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint in the folder that the cluster names; its job's shuffle files go with the job.

    Only where spark.checkpoint.dir is unset (tests) a folder of our own is named, and only where the master is local.
    """
    spark = df.sparkSession
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None:
            if not sc.master.startswith("local["):
                raise ValueError("spark.checkpoint.dir has to name a folder that all executors share")
            import tempfile

            named = tempfile.mkdtemp(prefix="ckpt")
        sc.setCheckpointDir(named)
    with setting(spark, "spark.sql.classic.shuffleDependency.fileCleanup.enabled", "true"):
        return df.select("*").checkpoint(eager=True)  # a frame takes the setting over when it is made


def placed(df: DataFrame, parts: int, key: str) -> DataFrame:
    """A checkpoint in partitions by key, which later plans know of and do not shuffle again.

    Only a plan that is not adaptive tells its checkpoint how its rows are placed, so adaptive planning rests for this one job.
    """
    with setting(df.sparkSession, "spark.sql.adaptive.enabled", "false"):
        return durable(df.repartition(parts, key))
