"""A shredded corpus on disk: a Parquet table for each element type, and the global relation of all of them in key order.

el/tag=<tag>/ holds an element type's rows, each file a range of its keys in order. global/ holds every row once more, each file
a range of all keys in order, and manifest/ says which range. The global relation is written when it is first asked for. Path ids and
key ranges are pushed to the scans, tags prune folders. Folders lie under the cluster's checkpoint folder, or where open() and
create() say. A GrowingStore writes each element table when it is first read, and the global relation by families of elements.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pathtable.sources.catalog import Catalog, PathRow
from pathtable.sources.tables import checkpoint_folder, tidy

#: Columns of a node; tag comes last in the element tables, where it names the folder.
COLUMNS = {"ord": "binary", "path_id": "int", "depth": "int", "doc": "bigint", "parent": "binary", "text": "string", "num": "double", "attrs": "map<string,string>", "tag": "string"}
SCHEMA = ", ".join(f"{k} {v}" for k, v in COLUMNS.items())
#: Longer lists of path ids become a semi join with a broadcast table of them (eight bytes an id, as many as the dictionary has paths).
LISTED = 1000


class Store:
    """A corpus: nodes, el() and at() read the element tables, relation() the global relation."""

    def __init__(self, spark: SparkSession, name: str, folder: str, catalog: Catalog, docs: int):
        self.spark, self.name, self.folder, self.catalog, self.docs = spark, name, folder, catalog, docs
        self._manifest: list[tuple[bytes, bytes, int, str]] | None = None

    # --- reading --------------------------------------------------------------------------------------------------

    @property
    def nodes(self) -> DataFrame:
        return self.spark.read.schema(SCHEMA).parquet(f"{self.folder}/el")

    def el(self, *tags: str) -> DataFrame:
        return self.nodes.where(F.col("tag").isin(*tags))

    def none(self) -> DataFrame:
        """No nodes."""
        return self.spark.createDataFrame([], SCHEMA)

    def passing(self, *tags: str, ids: set[int] | None = None, near: Near | None = None, every: int = 1) -> DataFrame:
        """The nodes with some tags (none named: all) for one pass; what is not stored yet stays so. Nodes off the paths of ids, and those
        that near rules out, may be missing. every > 1: about one node of so many, to see where keys lie."""
        rows = self.el(*tags) if tags else self.nodes
        return rows if every == 1 else rows.where(F.pmod(F.xxhash64("ord"), F.lit(every)) == 0)

    def counted(self, upto: int) -> DataFrame:
        """(ord, path_id, weight): all nodes, where a row may stand for weight nodes of a path whose keys agree in their first upto bytes."""
        return self.nodes.select("ord", "path_id", F.lit(1).cast("long").alias("weight"))

    #: Tags of inner nodes that stand in one stretch with all that is below them, or whose marks know how much that is.
    whole: frozenset[str] = frozenset()

    def stretches(self, tags: list[str], keys: bool) -> DataFrame:
        """All nodes as stretches, nodes that follow each other in document order: (ord, path_id, depth) of the first one, whose containers
        contain all of them; weight, their number; and marks, those with some tags: (tag, its place in tags; levels under the first one; at,
        where base is the first one's; below, how many of the stretch are below it, or for whole tags how many of all; ord, its key, if keys)."""
        return each(self.nodes, tags, keys)

    def portions(self, ids: set[int] | None) -> dict[str, set[int]]:
        """The paths of ids (None: all), by the family that makes their nodes, with all paths of the family that share a tag with them."""
        tags = {r.tag for i, r in self.catalog.rows.items() if ids is None or i in ids}
        return {"": self.catalog.ids(lambda r: r.tag in tags)}

    def at(self, ids: set[int]) -> DataFrame:
        """The nodes of some paths, from the element tables that can hold them."""
        if not ids:
            return self.none()
        return self.among(self.el(*sorted({self.catalog.rows[i].tag for i in ids})), ids)

    def narrow(self, ids: set[int]) -> DataFrame:
        """ord, path_id and doc of the nodes of some paths, for what needs no values."""
        return self.at(ids).select("ord", "path_id", "doc", "parent")

    def among(self, nodes: DataFrame, ids: set[int]) -> DataFrame:
        """The rows of nodes that are on some paths."""
        if len(ids) <= LISTED:
            return nodes.where(F.col("path_id").isin(*sorted(ids)) if ids else F.lit(False))
        return nodes.join(F.broadcast(self.spark.createDataFrame([(i,) for i in sorted(ids)], "path_id int")), "path_id", "left_semi")

    def relation(self, ids: set[int] | None = None) -> DataFrame:
        """All nodes in key order, file by file; ids says which paths will be asked for."""
        self._cluster()
        return self.spark.read.schema(SCHEMA).parquet(f"{self.folder}/global")

    def single(self) -> Store:
        """The same corpus with the global relation in place of the element tables (schema-oblivious)."""
        return GlobalStore(self)

    def manifest(self) -> DataFrame:
        """file, ord_min, ord_max, rows of the global relation: which files a key range can lie in."""
        self._cluster()
        return self.spark.read.parquet(f"{self.folder}/manifest")

    def bounds(self, nodes: DataFrame) -> list[bytes]:
        """Keys that cut nodes into segments: the files' first keys where a manifest is there, else quantiles of the nodes."""
        from pathtable.operators.structural import bounds_of

        if self._manifest is not None:
            return sorted({lo for lo, _, _, _ in self._manifest[1:]})
        return bounds_of(nodes, max(2, int(self.spark.conf.get("spark.sql.shuffle.partitions"))))

    def _files(self, ids: set[int]) -> list[tuple[bytes, bytes, int, str]]:
        """The manifest's rows that the nodes of some paths can lie in."""
        return self.segments()

    def segments(self) -> list[tuple[bytes, bytes, int, str]]:
        """The manifest in key order on the driver: one row a file."""
        if self._manifest is None:
            self._manifest = sorted((bytes(r.ord_min), bytes(r.ord_max), r.rows, r.file) for r in self.manifest().collect())
        return self._manifest

    def between(self, ranges: list[tuple[bytes, bytes]], ids: set[int]) -> DataFrame:
        """Rows of the global relation with keys in one of some ranges (both ends out), on some paths. Files that no range meets are not
        opened; the ranges go to the scan of the others."""
        files = [f for lo, hi, _, f in self._files(ids) if any(a <= hi and lo <= b for a, b in ranges)]
        if not files:
            return self.none()
        cond = F.lit(False)
        for a, b in ranges:
            cond = cond | ((F.col("ord") > F.lit(a)) & (F.col("ord") < F.lit(b)))
        return self.among(self.spark.read.schema(SCHEMA).parquet(*files).where(cond), ids)

    def keys_between(self, ranges: list[tuple[bytes, bytes]], ids: set[int]) -> DataFrame:
        """ord of what between() gives, or of more than that."""
        return self.between(ranges, ids).select("ord")

    # --- writing --------------------------------------------------------------------------------------------------

    def _cluster(self) -> None:
        if self._manifest is not None or readable(self.spark, f"{self.folder}/manifest"):
            return
        rows = self.nodes.select(*COLUMNS)
        rows.repartitionByRange("ord").sortWithinPartitions("ord").write.mode("overwrite").parquet(f"{self.folder}/global")
        r = self.spark.read.schema(SCHEMA).parquet(f"{self.folder}/global").select("ord", F.input_file_name().alias("file"))
        r.groupBy("file").agg(F.min("ord").alias("ord_min"), F.max("ord").alias("ord_max"), F.count(F.lit(1)).alias("rows")).coalesce(1).write.mode("overwrite").parquet(f"{self.folder}/manifest")

    @classmethod
    def create(cls, spark: SparkSession, name: str, nodes: DataFrame, catalog: Catalog, docs: int, folder: str | None = None) -> Store:
        """Write nodes (with the columns of COLUMNS) as element tables."""
        folder = folder or f"{checkpoint_folder(spark)}/store-{name}-{uuid.uuid4().hex}"
        nodes.select(*COLUMNS).repartitionByRange("tag", "ord").sortWithinPartitions("tag", "ord").write.mode("overwrite").partitionBy("tag").parquet(f"{folder}/el")
        write_paths(spark, name, catalog, docs, folder)
        return cls(spark, name, folder, catalog, docs)

    @classmethod
    def open(cls, spark: SparkSession, folder: str) -> Store:
        """A store that create() has written."""
        head, *rows = sorted((json.loads(r.value) for r in spark.read.text(f"{folder}/paths").collect()), key=lambda r: (len(r) > 2, r[0]))
        return cls(spark, head[0], folder, Catalog([PathRow(*r) for r in rows]), head[1])


class GlobalStore(Store):
    """All reads go to the global relation, by tag and path."""

    def __init__(self, of: Store):
        super().__init__(of.spark, of.name, of.folder, of.catalog, of.docs)
        self.of = of

    @property
    def nodes(self) -> DataFrame:
        return self.relation()

    def relation(self, ids: set[int] | None = None) -> DataFrame:
        return self.of.relation(ids)

    def el(self, *tags: str) -> DataFrame:
        return self.relation(self.catalog.ids(lambda r: r.tag in tags)).where(F.col("tag").isin(*tags))

    def at(self, ids: set[int]) -> DataFrame:
        return self.among(self.relation(ids), ids) if ids else self.none()

    def manifest(self) -> DataFrame:
        return self.of.manifest()

    def segments(self) -> list[tuple[bytes, bytes, int, str]]:
        return self.of.segments()

    def _files(self, ids: set[int]) -> list[tuple[bytes, bytes, int, str]]:
        return self.of._files(ids)


@dataclass(frozen=True)
class Family:
    """Elements that one pass over the base tables makes: a row's own one and the leaves beside it. make(tags, ranged, near, every, upto) gives the
    columns of COLUMNS for some tags (None: all), with ranged in key order, each partition a range of the keys; near and every as for
    passing(), upto (0: each node has a row) as for counted(), with weight beside the columns where rows stand for several. ids are the family's paths; ranged says whether its element tables are cut by key range as well.
    stretches(tags, keys) gives what Store.stretches() says, or None if another family's have the nodes; without it each node is one."""

    ids: frozenset[int]
    make: Callable[..., DataFrame]
    ranged: bool = True
    stretches: Callable[[list[str], bool], DataFrame | None] | None = None


MARK = "array<struct<tag:int,levels:int,at:bigint,below:bigint{}>>"


def mark(tag: int, levels: Column | int, at: Column | int, below: Column | int, ord_: Column | None = None) -> Column:
    """A node in the marks of a stretch."""
    num = lambda x, kind: (F.lit(x) if isinstance(x, int) else x).cast(kind)
    own = [F.lit(tag).alias("tag"), num(levels, "int").alias("levels"), num(at, "bigint").alias("at"), num(below, "bigint").alias("below")]
    return F.struct(*own, *([] if ord_ is None else [ord_.alias("ord")]))


def marks(some: list[Column], keys: bool) -> Column:
    """Those that aren't null."""
    return (F.filter(F.array(*some), lambda x: x.isNotNull()) if some else F.array()).cast(MARK.format(",ord:binary" if keys else ""))


def each(nodes: DataFrame, tags: list[str], keys: bool) -> DataFrame:
    """Every node as a stretch of its own."""
    some = [F.when(F.col("tag") == t, mark(k, 0, 0, 0, F.col("ord") if keys else None)) for k, t in enumerate(tags)]
    return nodes.select("ord", "path_id", "depth", F.lit(1).cast("long").alias("weight"), F.lit(0).cast("long").alias("base"), marks(some, keys).alias("marks"))


class Near:
    """A filter for rows on their way to be nodes: out goes what lies neither on the way to some keys of one length nor below them. keys
    has them as ord and is broadcast, so it must be small."""

    def __init__(self, keys: DataFrame, length: int, folder: str):
        self.keys, self.length, self.folder, self.kept = keys, length, folder, {}

    def __call__(self, rows: DataFrame, length: int) -> DataFrame:
        """The rows, whose keys (ord) have a length of length, that may matter."""
        n = min(length, self.length)
        keys = self.keys.select(F.substring("ord", 1, n).alias("_near"))
        return rows.join(F.broadcast(keys.distinct() if n < self.length else keys), F.substring("ord", 1, n) == F.col("_near"), "left_semi")

    def once(self, name: str, make: Callable[[], DataFrame]) -> tuple[DataFrame, int]:
        """A frame that several passes need, written once, and its number of rows."""
        if name not in self.kept:
            d = stored(self.keys.sparkSession, make, f"{self.folder}/{name}")
            self.kept[name] = (d, d.count())
        return self.kept[name]


def stored(spark: SparkSession, make: Callable[[], DataFrame], folder: str) -> DataFrame:
    """A frame written as Parquet; its shuffle files go as soon as it is there."""
    with tidy(spark):
        make().select("*").write.option("compression", "zstd").parquet(folder)
    return spark.read.parquet(folder)


class GrowingStore(Store):
    """A corpus of families. An element table is written when it is first read; the global relation is kept by family, each in key order in
    files of its own, written when a path of the family is first asked for. So a query leaves on disk what it reads, and no more."""

    def __init__(self, spark: SparkSession, name: str, folder: str, catalog: Catalog, docs: int, families: dict[str, Family], whole: frozenset[str] = frozenset()):
        super().__init__(spark, name, folder, catalog, docs)
        self.whole = whole
        self.families, self._stored, self._clustered = families, {}, {}

    def _of(self, ids: set[int] | None) -> list[str]:
        return [n for n, f in self.families.items() if ids is None or f.ids & ids]

    def _tags(self, name: str, ids: set[int] | None = None) -> set[str]:
        return {self.catalog.rows[i].tag for i in self.families[name].ids if ids is None or i in ids}

    @property
    def nodes(self) -> DataFrame:
        return self.el(*self.catalog.by_tag)

    def el(self, *tags: str) -> DataFrame:
        return self._tables(set(tags), None)

    def at(self, ids: set[int]) -> DataFrame:
        return self.among(self._tables({self.catalog.rows[i].tag for i in ids}, ids), ids) if ids else self.none()

    def _tables(self, tags: set[str], ids: set[int] | None) -> DataFrame:
        """Element tables, with all nodes of the families that the paths of ids (None: all) belong to."""
        for n, f in self.families.items():
            has = self._stored.setdefault(n, set())
            new = (tags & self._tags(n, ids)) - has
            if new:
                self._write(f.make(new, f.ranged), f"{self.folder}/el", "tag")
                has |= new
        return super().nodes.where(F.col("tag").isin(*sorted(tags))) if any(self._stored.values()) else self.none()

    def passing(self, *tags: str, ids: set[int] | None = None, near: Near | None = None, every: int = 1) -> DataFrame:
        out = None
        for n, f in self.families.items():
            of = self._tags(n, ids)
            if of and not tags or set(tags) & of:
                rows = f.make(set(tags) & of if tags else None if ids is None else of, False, near, every)
                out = rows if out is None else out.unionByName(rows)
        return self.none() if out is None else out

    def counted(self, upto: int) -> DataFrame:
        out = None
        for f in self.families.values():
            rows = f.make(None, False, None, 1, upto)
            rows = rows.select("ord", "path_id", (F.col("weight") if "weight" in rows.columns else F.lit(1).cast("long")).alias("weight"))
            out = rows if out is None else out.unionByName(rows)
        return self.none().select("ord", "path_id", F.lit(1).cast("long").alias("weight")) if out is None else out

    def stretches(self, tags: list[str], keys: bool) -> DataFrame:
        out = None
        for f in self.families.values():
            rows = f.stretches(tags, keys) if f.stretches else each(f.make(None, False), tags, keys)
            if rows is not None:
                out = rows if out is None else out.unionByName(rows)
        return each(self.none(), tags, keys) if out is None else out

    def portions(self, ids: set[int] | None) -> dict[str, set[int]]:
        out = {}
        for n, f in self.families.items():
            tags = self._tags(n, ids)
            if tags:
                out[n] = {i for i in f.ids if self.catalog.rows[i].tag in tags}
        return out

    def relation(self, ids: set[int] | None = None) -> DataFrame:
        names = self._of(ids)
        self._cluster(names)
        return self.spark.read.schema(SCHEMA).parquet(*[f"{self.folder}/global/{n}" for n in names]) if names else self.none()

    def manifest(self) -> DataFrame:
        return self.spark.createDataFrame([(f, bytearray(lo), bytearray(hi), n) for lo, hi, n, f in self._files(set(self.catalog.rows))], "file string, ord_min binary, ord_max binary, rows long")

    def segments(self) -> list[tuple[bytes, bytes, int, str]]:
        if self._manifest is None:
            self._manifest = self._files(set(self.catalog.rows))
        return self._manifest

    def _files(self, ids: set[int]) -> list[tuple[bytes, bytes, int, str]]:
        names = self._of(ids)
        self._cluster(names)
        return sorted(x for n in names for x in self._clustered[n])

    def _cluster(self, names: list[str] | None = None) -> None:
        for n in self.families if names is None else names:
            if n not in self._clustered:
                folder = f"{self.folder}/global/{n}"
                self._write(self.families[n].make(None, True), folder)
                r = self.spark.read.schema(SCHEMA).parquet(folder).select("ord", F.input_file_name().alias("file"))
                got = r.groupBy("file").agg(F.min("ord").alias("lo"), F.max("ord").alias("hi"), F.count(F.lit(1)).alias("rows")).collect()
                self._clustered[n] = [(bytes(x.lo), bytes(x.hi), x.rows, x.file) for x in got]

    def _write(self, rows: DataFrame, folder: str, *by: str) -> None:
        """Files that keep the order of rows: a writer for each tag is open at a time, so that rows are not sorted by tag."""
        with tidy(self.spark, spark_sql_maxConcurrentOutputFileWriters="64"):
            w = rows.select("*").write.mode("append" if by else "overwrite").option("compression", "zstd").option("parquet.block.size", 16 << 20)
            (w.partitionBy(*by) if by else w).parquet(folder)


def readable(spark: SparkSession, folder: str) -> bool:
    """Does the folder hold a finished Parquet table?"""
    from pyspark.errors import AnalysisException

    try:
        spark.read.parquet(folder)
        return True
    except AnalysisException:
        return False


def write_paths(spark: SparkSession, name: str, catalog: Catalog, docs: int, folder: str) -> None:
    """The dictionary: one small file of JSON lines."""
    rows = spark.createDataFrame([(json.dumps([name, docs]),), *((json.dumps([r.path_id, r.path, r.tag, r.depth, r.key_len, r.n_rows]),) for r in catalog.rows.values())], "value string")
    rows.coalesce(1).write.mode("overwrite").text(f"{folder}/paths")
