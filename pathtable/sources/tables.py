"""Given tables, and a reliable cut of lineage for the shredded forms."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def stream(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The table as a file stream; event time becomes a proper timestamp, which watermarks need."""
    schema = table(spark, sf_dir, name).schema
    s = spark.readStream.schema(schema).option("pathGlobFilter", f"{name}*.parquet").option("recursiveFileLookup", "true").parquet(sf_dir)
    return s.select(*[F.col(c).cast("timestamp").alias(c) if t == "timestamp_ntz" else F.col(c) for c, t in s.dtypes])


def checkpoint_folder(spark: SparkSession) -> str:
    """The folder that the cluster names for checkpoints; one of our own only where none is named and the master is local (tests)."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None:
            if not sc.master.startswith("local["):
                raise ValueError("spark.checkpoint.dir has to name a folder that all executors share")
            import tempfile

            named = tempfile.mkdtemp(prefix="pathtable")
        sc.setCheckpointDir(named)
    return sc.getCheckpointDir()


def durable(df: DataFrame) -> DataFrame:
    """A checkpoint in the folder that the cluster names."""
    checkpoint_folder(df.sparkSession)
    return df.checkpoint(eager=True)


@contextmanager
def tidy(spark: SparkSession, **more: str) -> Iterator[None]:
    """Frames made in here give their shuffle files back as soon as they have run. more: further settings, _ for the dots."""
    now = {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true", **{k.replace("_", "."): v for k, v in more.items()}}
    was = {k: spark.conf.get(k, None) for k in now}
    try:
        for k, v in now.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in was.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
