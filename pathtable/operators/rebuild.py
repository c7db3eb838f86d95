"""Rebuilding the subtree below each target: direct, basic, hybrid and single-relation; and rows to XML text.

All four give rows (target_no, target, ord, path_id, depth, tag, text, attrs) with the target's own row.

direct   targets from the element tables; the union of the tables that can hold a descendant meets them in one join, and one
         sort orders all rows
basic    each of those tables meets the targets by itself, and rows are sorted within a target's partition
hybrid   targets from the element tables, subtrees from the global relation alone: only its files that a target's range meets
         are read, in key order
single   targets as well from the global relation

Serializing. A row opens its element and closes as many as the next row's depth asks for. Rows are cut by target and by key
segments, so that a target as large as its document is written by many tasks; only the depth of the next
range's first row crosses a cut.

xml() has no row for each target that a node is below. Each node's text is dealt out once, by key segment, with a mark for
each target; the text of a target is a stretch of its segment's text, and stretches of targets that meet several segments are put together.
The methods differ in where the nodes come from: one pass over the tables that can hold some (direct), a pass for each table, whose
nodes at or below targets are kept (basic), the global relation (hybrid, single).
"""

from __future__ import annotations

import uuid
from bisect import bisect_left, bisect_right
from collections.abc import Iterator

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pathtable.functions import dewey
from pathtable.operators.engine import Engine, Options, Result, numbered
from pathtable.operators.structural import CASES, SEARCHED, bounds_of, by_path, containers, lengths, segment
from pathtable.sources.store import Near, stored
from pathtable.sources.tables import checkpoint_folder, tidy

METHODS = ("direct", "basic", "hybrid", "single")
KEEP = ["ord", "path_id", "depth", "tag", "text", "attrs"]
#: Ranges that cover all targets, for the choice of files and row groups.
RANGES = 64
#: Nodes of a segment of xml(), about; nodes that are looked at for the segments' bounds, about; bytes of text that one batch gives out.
SEGMENT, LOOKED, BATCH = 200_000, 500_000, 16 << 20


def number(targets: DataFrame, mode: str = "sparse") -> DataFrame:
    """target_no in key order, the same in each evaluation. dense: 0, 1, 2, ...; sparse: increasing, segment by segment without counts."""
    t = targets.select("ord", F.col("path_id").alias("target_path"))
    if mode == "dense":
        return numbered(t, "target_no").withColumnRenamed("ord", "target")
    bounds = bounds_of(t, max(2, int(t.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    t = t.withColumn("_s", segment(F.col("ord"), bounds))
    place = F.row_number().over(Window.partitionBy("_s").orderBy("ord"))
    return t.withColumn("target_no", F.shiftleft(F.col("_s").cast("long"), 33) + place - 1).withColumnRenamed("ord", "target").drop("_s")


def ranges(targets: DataFrame) -> list[tuple[bytes, bytes]]:
    """At most RANGES key ranges (both ends out) that cover the subtrees of all targets."""
    t = targets.select("ord").repartitionByRange(RANGES, "ord").groupBy(F.spark_partition_id().alias("p")).agg(F.min("ord").alias("lo"), F.max(dewey.upper(F.col("ord"))).alias("hi"))
    # a target's own row is in: the range opens before it
    return sorted((bytes(r.lo)[:-1] if bytes(r.lo)[-1:] == b"\0" else bytes(r.lo)[:-1] + bytes([bytes(r.lo)[-1] - 1]) + b"\xff" * 8, bytes(r.hi)) for r in t.collect())


def rebuild(engine: Engine, path: str | Result, method: str = "hybrid", numbering: str = "sparse") -> DataFrame:
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")
    cat, store = engine.cat, engine.store
    if method == "single" and isinstance(path, str):
        engine = Engine(store, Options.single_relation())
    targets = engine.select(path) if isinstance(path, str) else path
    pairs = {(a, d) for a in targets.ids for d in (a, *cat.below(a))}
    t = number(targets.df, numbering)
    out = ["target_no", "target", *KEEP]
    if not pairs:
        return t.join(store.none().select(*KEEP), F.col("target") == F.col("ord")).select(*out)
    lens = lengths(cat, pairs)
    meet = lambda rows, ids: containers(rows, {i: lens[i] for i in ids}, "_up").join(t, F.col("_up") == F.col("target")).select(*out)
    if method in ("direct", "basic"):
        tables: dict[str, set[int]] = {}
        for d in lens:
            tables.setdefault(cat.rows[d].tag, set()).add(d)
        parts = [(store.among(store.el(tag), ids).select(*KEEP), ids) for tag, ids in sorted(tables.items())]
        if method == "direct":
            source = parts[0][0]
            for p, _ in parts[1:]:
                source = source.unionByName(p)
            return meet(source, set(lens)).orderBy("target_no", "ord")
        rows = meet(*parts[0])
        for p, ids in parts[1:]:
            rows = rows.unionByName(meet(p, ids))
        return rows.repartition("target_no").sortWithinPartitions("target_no", "ord")
    return meet(store.between(ranges(targets.df), set(lens)).select(*KEEP), set(lens))


def escape(c: Column) -> Column:
    for a, b in (("&", "&amp;"), ("<", "&lt;"), (">", "&gt;"), ('"', "&quot;")):
        c = F.replace(c, F.lit(a), F.lit(b))
    return c


def fragments(engine: Engine, rows: DataFrame) -> DataFrame:
    """(target_no, seg, ord, piece): pieces of text that, in order of ord, make up the target's XML."""
    bounds = engine.store.bounds(rows)
    rows = rows.withColumn("seg", segment(F.col("ord"), bounds)).withColumn("_names", by_path({i: r.path[1:] for i, r in engine.cat.rows.items()}))
    w = Window.partitionBy("target_no", "seg").orderBy("ord")
    # of each target and range the first row's depth, for the range before it; a target has as many rows here as it meets files
    firsts = rows.groupBy("target_no", "seg").agg(F.min(F.struct("ord", "depth")).alias("f"))
    by_target = Window.partitionBy("target_no").orderBy("seg")
    firsts = firsts.select("target_no", "seg", F.lead("f.depth").over(by_target).alias("_next"), F.min("f.depth").over(Window.partitionBy("target_no")).alias("_top"))
    d = rows.join(firsts, ["target_no", "seg"])
    closes = F.col("depth") - F.coalesce(F.lead("depth").over(w), F.col("_next"), F.col("_top")) + 1
    d = d.withColumn("_closes", F.greatest(closes, F.lit(0)))
    return d.select("target_no", "seg", "ord", F.concat(opened(), closed(F.col("_names"), F.col("_closes"))).alias("piece"))


def opened() -> Column:
    """A node's own text: its start tag and what it says."""
    pairs = F.filter(F.map_entries("attrs"), lambda e: e["value"].isNotNull())
    attrs = F.array_join(F.transform(F.array_sort(pairs), lambda e: F.concat(F.lit(" "), e["key"], F.lit('="'), escape(e["value"]), F.lit('"'))), "")
    return F.concat(F.lit("<"), F.col("tag"), F.coalesce(attrs, F.lit("")), F.lit(">"), F.coalesce(escape(F.col("text")), F.lit("")))


def closed(names: Column, n: Column) -> Column:
    """End tags of the last n names of a path."""
    return F.array_join(F.transform(F.slice(F.reverse(F.split(names, "/")), F.lit(1), n), lambda t: F.concat(F.lit("</"), t, F.lit(">"))), "")


def to_xml(engine: Engine, rows: DataFrame) -> DataFrame:
    """(target_no, xml), one string a target: strings of ranges first, then of targets. Larger ones are for write()."""
    joined = lambda c: F.array_join(F.transform(F.array_sort(F.collect_list(F.struct(c, "piece"))), lambda x: x["piece"]), "")
    parts = fragments(engine, rows).groupBy("target_no", "seg").agg(joined("ord").alias("piece"))
    return parts.groupBy("target_no").agg(joined("seg").alias("xml"))


def xml(engine: Engine, path: str | Result, method: str = "hybrid") -> DataFrame:
    """(target_no, xml): the text of each target's subtree; target_no counts targets in key order from 0."""
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")
    spark, cat = engine.store.spark, engine.cat
    if method == "single" and isinstance(path, str):
        engine = Engine(engine.store, Options.single_relation())
    targets = engine.select(path) if isinstance(path, str) else path
    lens = lengths(cat, {(a, d) for a in targets.ids for d in (a, *cat.below(a))})
    if not lens:
        return spark.createDataFrame([], "target_no long, xml string")
    folder = f"{checkpoint_folder(spark)}/xml-{uuid.uuid4().hex}"
    found = stored(spark, lambda: targets.df.select("ord", "path_id"), f"{folder}/found")
    t = stored(spark, lambda: number(found, "dense").select(F.col("target").alias("ord"), "target_no"), f"{folder}/targets")
    parts = max(2, int(spark.conf.get("spark.sql.shuffle.partitions")))
    with tidy(spark):
        rows, keys = _texts(engine, found, t, lens, method, folder)
        bounds = bounds_of(keys, max(parts, min(CASES, cat.count(set(lens)) // SEGMENT)))
    at, to = segment(F.col("ord"), bounds), segment(dewey.upper(F.col("ord")), bounds)
    marks = t.withColumn("at", at).withColumn("to", to).select(F.explode(F.sequence("at", "to")).alias("seg"), "ord", "target_no", "at", "to")
    both = rows.select(at.alias("seg"), "ord", "depth", "path_id", "head").unionByName(marks, allowMissingColumns=True)
    both = both.repartition("seg").sortWithinPartitions("seg", "ord")
    names = {i: r.path.split("/")[1:] for i, r in cat.rows.items() if i in lens}
    whole = both.mapInArrow(_stretches(names, True), "target_no long, xml string")
    some = both.mapInArrow(_stretches(names, False), "target_no long, seg int, piece string, first int, last int, path_id int")
    w = Window.partitionBy("target_no")
    ends = F.greatest(F.col("last") - F.coalesce(F.lead("first").over(w.orderBy("seg")), F.min("first").over(w)) + 1, F.lit(0))
    some = some.withColumn("_ends", ends).withColumn("_names", by_path({i: "/".join(x) for i, x in names.items()}))
    some = some.select("target_no", "seg", F.concat("piece", closed(F.col("_names"), F.col("_ends"))).alias("piece"))
    joined = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("seg", "piece"))), lambda x: x["piece"]), "")
    return whole.unionByName(some.groupBy("target_no").agg(joined.alias("xml")))


def _texts(engine: Engine, found: DataFrame, t: DataFrame, lens: dict[int, list[int]], method: str, folder: str) -> tuple[DataFrame, DataFrame]:
    """(ord, depth, path_id, head) of the nodes at or below targets, and keys (ord) that lie as theirs do. Nodes below no target may be
    there as well: targets of one key length that fit in memory pick nodes before they are dealt out, others afterwards."""
    cat, store, ids = engine.cat, engine.store, set(lens)
    sizes = {n for v in lens.values() for n in v}
    small = len(sizes) == 1 and (t.agg(F.sum(F.octet_length("ord"))).first()[0] or 0) <= SEARCHED

    def told(rows: DataFrame) -> DataFrame:
        rows = store.among(rows.select("ord", "depth", "path_id", "tag", "text", "attrs"), ids)
        if small:
            rows = rows.join(F.broadcast(t.select(F.col("ord").alias("_t"))), dewey.trunc(F.col("ord"), min(sizes)) == F.col("_t"), "left_semi")
        return rows.select("ord", "depth", "path_id", opened().alias("head"))

    if method not in ("direct", "basic"):
        cuts = ranges(found)
        every = F.pmod(F.xxhash64("ord"), F.lit(max(1, cat.count(ids) // LOOKED))) == 0
        return told(store.between(cuts, ids)), store.keys_between(cuts, ids).where(every)
    near = Near(t.select("ord"), min(sizes), folder) if small else None
    tags = sorted({cat.rows[d].tag for d in ids})
    keys = store.among(store.passing(*tags, ids=ids, near=near, every=max(1, cat.count(ids) // LOOKED)), ids)
    if method == "direct":
        return told(store.passing(*tags, ids=ids, near=near)), keys
    out = None
    for tag in tags:  # each table meets the targets by itself
        own = {d for d in ids if cat.rows[d].tag == tag}
        rows = stored(store.spark, lambda: told(store.passing(tag, ids=own, near=near)), f"{folder}/table-{tag}")  # noqa: B023
        out = rows if out is None else out.unionByName(rows)
    return out, keys


def _stretches(names: dict[int, list[str]], whole: bool):
    """From rows sorted by (seg, ord), nodes and marks of targets (target_no is not null): the text of each target that lies in one segment
    (whole), or the piece that a segment has of each other target, with the depths of its first and last node and the last one's path."""
    import pyarrow as pa
    import pyarrow.compute as pc

    def closing(path: int, n: int) -> str:
        return "".join(f"</{t}>" for t in reversed(names[path][-n:])) if n > 0 else ""

    def done(seg: int, held: list) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(held)
        mark = pc.is_valid(t["target_no"])
        marks = t.filter(pc.and_(mark, pc.equal(t["at"], t["to"]) if whole else pc.not_equal(t["at"], t["to"])))
        rows = t.filter(pc.invert(mark)).combine_chunks()
        n = len(rows)
        if not n or not len(marks):
            return
        keys, depth, path = rows["ord"].to_pylist(), rows["depth"].to_numpy(), rows["path_id"].to_numpy()
        # before each node the end tags of those that end with the node before it
        ends = np.concatenate([[0], np.maximum(depth[:-1] - depth[1:] + 1, 0)]).astype(np.int64)
        codes, which = np.unique(np.concatenate([[0], path[:-1]]).astype(np.int64) << 32 | ends, return_inverse=True)
        kinds = pa.array([closing(int(c) >> 32, int(c) & 0xFFFFFFFF) for c in codes], pa.large_string())
        ended = kinds.take(pa.array(which))
        heads = rows["head"].cast(pa.large_string())
        heads = heads.combine_chunks() if isinstance(heads, pa.ChunkedArray) else heads
        text = pa.concat_arrays([pc.binary_join_element_wise(ended, heads, pa.scalar("", pa.large_string()))])
        _, offsets, data = text.buffers()
        place = np.frombuffer(offsets, np.int64)[text.offset : text.offset + n + 1]
        start, data = (place[:-1] + pc.binary_length(ended).to_numpy()).tolist(), memoryview(data)
        place = place.tolist()
        out, size = [], 0
        for key, no in zip(marks["ord"].to_pylist(), marks["target_no"].to_pylist(), strict=True):
            a = bisect_left(keys, key)
            e = bisect_right(keys, key + dewey.TOP, a)
            if e == a:
                continue
            piece = bytes(data[start[a] : place[e]])
            if whole:
                out.append((no, piece + closing(int(path[e - 1]), int(depth[e - 1] - depth[a] + 1)).encode()))
            else:
                out.append((no, seg, piece, int(depth[a]), int(depth[e - 1]), int(path[e - 1])))
            size += len(piece)
            if size > BATCH:
                yield batch(out)
                out, size = [], 0
        if out:
            yield batch(out)

    def batch(out: list[tuple]) -> pa.RecordBatch:
        c = list(zip(*out, strict=True))
        text = lambda x: pa.array(x, pa.binary()).cast(pa.string())
        if whole:
            return pa.RecordBatch.from_arrays([pa.array(c[0], pa.int64()), text(c[1])], ["target_no", "xml"])
        return pa.RecordBatch.from_arrays([pa.array(c[0], pa.int64()), pa.array(c[1], pa.int32()), text(c[2]), *[pa.array(x, pa.int32()) for x in c[3:]]], ["target_no", "seg", "piece", "first", "last", "path_id"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []
        for b in batches:
            seg = b.column("seg").to_numpy(zero_copy_only=False)
            cuts = [0, *(np.flatnonzero(np.diff(seg)) + 1).tolist(), len(seg)]
            for lo, hi in zip(cuts, cuts[1:], strict=False):
                if lo == hi:
                    continue
                if held and seg[lo] != now:
                    yield from done(int(now), held)
                    held = []
                now = seg[lo]
                held.append(b.slice(lo, hi - lo))
        if held:
            yield from done(int(now), held)

    return run


def xml_stack(engine: Engine, path: str | Result, method: str = "hybrid") -> DataFrame:
    """(target_no, xml) by a stack in Python, one pass over rows in order: the baseline of the native serializer."""
    from html import escape as esc

    import pandas as pd

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        now, out, stack, top = None, [], [], 0

        def done():
            return pd.DataFrame({"target_no": [now], "xml": ["".join(out) + "".join(f"</{t}>" for t in reversed(stack))]})

        for b in batches:
            for no, depth, tag, text, attrs in b[["target_no", "depth", "tag", "text", "attrs"]].itertuples(index=False):
                if no != now:
                    if now is not None:
                        yield done()
                    now, out, stack, top = no, [], [], depth
                while len(stack) > depth - top:
                    out.append(f"</{stack.pop()}>")
                pairs = sorted((k, v) for k, v in (dict(attrs) if attrs is not None else {}).items() if v is not None)
                out.append(f"<{tag}" + "".join(f' {k}="{esc(v, False).replace(chr(34), "&quot;")}"' for k, v in pairs) + ">")
                out.append(esc(text, False).replace('"', "&quot;") if isinstance(text, str) else "")
                stack.append(tag)
        if now is not None:
            yield done()

    rows = rebuild(engine, path, method, "dense").repartition("target_no").sortWithinPartitions("target_no", "ord")
    return rows.mapInPandas(run, "target_no long, xml string")


def write(engine: Engine, path: str | Result, folder: str, method: str = "hybrid") -> None:
    """Sink for targets of any size: ordered pieces, one line each, in files split by ranges of (target, key)."""
    f = fragments(engine, rebuild(engine, path, method))
    f.repartitionByRange("target_no", "ord").sortWithinPartitions("target_no", "ord").select("piece").write.mode("overwrite").text(folder)
