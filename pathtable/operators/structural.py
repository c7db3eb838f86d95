"""Structural joins: which nodes of one set contain which of another, by eight algorithms.

anc and desc have (ord, path_id); the result has (anc_ord, desc_ord) for strict containment, or with how='left_semi' /
'left_anti' the rows of desc that have / lack a container.

Three of the algorithms work within key segments, ranges of keys that the global relation's manifest gives. A node lies in
one segment; a context counts in each segment that its subtree meets, so that no context, however large, makes one task of its
subtree. Nothing is fetched to the driver but the segments' bounds.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pathtable.functions import dewey
from pathtable.sources.catalog import Catalog

ALGORITHMS = ("theta", "index_nl", "broadcast_search", "prefix_hash", "stack_merge", "sort_merge", "bucket_range", "prefix_explode")
#: Most bytes of context keys that are broadcast to be searched; with more, the search goes on within segments.
SEARCHED = 64 << 20
#: Bounds that one CASE expression tells apart; a longer list is searched by an Arrow function.
CASES = 256
#: Keys from which bounds are taken.
SEEN = 10_000
#: Keys that are packed together.
PACKED = 500_000
PAIRS = "anc_ord binary, desc_ord binary"


def lengths(cat: Catalog, pairs: set[tuple[int, int]]) -> dict[int, list[int]]:
    """For each lower path the key lengths of its containers."""
    out: dict[int, set[int]] = {}
    for a, d in pairs:
        out.setdefault(d, set()).add(cat.rows[a].key_len)
    return {d: sorted(v) for d, v in out.items()}


def by_path(values: dict[int, object], default=None):
    """A CASE over path ids, grouped by value."""
    groups: dict = {}
    for k, v in values.items():
        groups.setdefault(tuple(v) if isinstance(v, list) else v, []).append(k)
    lit = lambda v: F.array(*[F.lit(x) for x in v]) if isinstance(v, tuple) else F.lit(v)
    if len(groups) == 1:
        return lit(next(iter(groups)))
    out = None
    for v, ks in groups.items():
        cond = F.col("path_id").isin(ks)
        out = F.when(cond, lit(v)) if out is None else out.when(cond, lit(v))
    return out


def containers(nodes: DataFrame, lens: dict[int, list[int]], name: str = "up") -> DataFrame:
    """nodes with the key of each container; one row a length, which is one row in all unless paths recurse."""
    if all(len(v) == 1 for v in lens.values()):
        return nodes.withColumn(name, dewey.trunc(F.col("ord"), by_path({d: v[0] for d, v in lens.items()})))
    return nodes.withColumn("_len", F.explode(by_path(lens))).withColumn(name, F.substring(F.col("ord"), F.lit(1), F.col("_len"))).drop("_len")


def all_pairs(cat: Catalog) -> set[tuple[int, int]]:
    return {(a, d) for d in cat.rows for a in cat.ancestors(d)}


def bounds_of(nodes: DataFrame, parts: int) -> list[bytes]:
    """Keys that cut nodes into some parts of about the same size: quantiles of the SEEN keys with the least hashes. One pass, no shuffle
    of the nodes; which keys they are moves no node out of a result."""
    keys = sorted({bytes(r[0]) for r in nodes.select("ord").orderBy(F.xxhash64("ord")).limit(SEEN).collect()})
    return sorted({keys[k * len(keys) // parts] for k in range(1, parts)} - set(keys[:1])) if keys else []


def segment(key: Column, bounds: list[bytes]) -> Column:
    """The number of bounds at or under a key."""
    if not bounds:
        return F.lit(0)
    if len(bounds) <= CASES:

        def halved(lo: int, hi: int) -> Column:
            if lo == hi:
                return F.lit(lo)
            mid = (lo + hi) // 2
            return F.when(key < F.lit(bounds[mid]), halved(lo, mid)).otherwise(halved(mid + 1, hi))

        return halved(0, len(bounds))

    @F.pandas_udf("int")
    def found(keys: pd.Series) -> pd.Series:
        from bisect import bisect_right

        return pd.Series([bisect_right(bounds, bytes(k)) for k in keys], dtype="int32")

    return found(key)


def in_segments(anc: DataFrame, desc: DataFrame, bounds: list[bytes]) -> tuple[DataFrame, DataFrame]:
    """(anc_ord, seg) once for each segment that a context's subtree meets, and (desc_ord, seg)."""
    a = anc.withColumn("_to", segment(dewey.upper(F.col("anc_ord")), bounds)).withColumn("seg", F.explode(F.sequence(segment(F.col("anc_ord"), bounds), F.col("_to"))))
    return a.select("anc_ord", "seg"), desc.select("desc_ord", segment(F.col("desc_ord"), bounds).alias("seg"))


def join(anc: DataFrame, desc: DataFrame, cat: Catalog, anc_ids: set[int], desc_ids: set[int], algo: str = "prefix_hash", how: str = "inner", hint: str | None = None, bounds: list[bytes] | None = None) -> DataFrame:
    """bounds: segment bounds for index_nl, stack_merge and sort_merge; taken from desc where they are not given."""
    a, d = anc.select(F.col("ord").alias("anc_ord")), desc.select(F.col("ord").alias("desc_ord"), "path_id", F.col("ord"))
    pairs = cat.pairs(anc_ids, desc_ids)
    if how in ("left_semi", "left_anti"):
        keyed = containers(desc, lengths(cat, pairs), "_up") if pairs else desc.withColumn("_up", F.lit(None).cast("binary"))
        hit = keyed.join(a, F.col("_up") == F.col("anc_ord"), "left_semi").drop("_up").dropDuplicates(["ord"])
        return hit if how == "left_semi" else desc.join(hit.select(F.col("ord").alias("_hit")), F.col("ord") == F.col("_hit"), "left_anti")
    inside = (F.col("desc_ord") > F.col("anc_ord")) & (F.col("desc_ord") < dewey.upper(F.col("anc_ord")))
    sizes = sorted({cat.rows[x].key_len for x in anc_ids})
    if algo == "theta":  # what Spark makes of a range condition alone
        return a.join(d, inside).select("anc_ord", "desc_ord")
    if algo == "prefix_hash":
        k = containers(d, lengths(cat, pairs)) if pairs else d.withColumn("up", F.lit(None).cast("binary"))
        return (a.hint(hint) if hint else a).join(k, F.col("anc_ord") == F.col("up")).select("anc_ord", "desc_ord")
    if algo == "prefix_explode":
        k = d.withColumn("up", F.explode(F.transform(F.sequence(F.lit(1), dewey.depth(F.col("ord"))), lambda n: F.substring(F.col("ord"), F.lit(1), n * 8)))).where("up <> desc_ord")
        return a.join(k, F.col("anc_ord") == F.col("up")).select("anc_ord", "desc_ord")
    if algo == "bucket_range":
        # bins are prefixes of the shortest container key; a container lies in exactly one
        cut = min(sizes, default=8)
        bin_ = lambda c: F.xxhash64(F.substring(F.col(c), 1, cut))
        return a.withColumn("g", bin_("anc_ord")).join(d.withColumn("h", bin_("desc_ord")), (F.col("g") == F.col("h")) & inside).select("anc_ord", "desc_ord")
    if algo == "broadcast_search":
        need = a.agg(F.sum(F.octet_length("anc_ord"))).first()[0] or 0
        if need <= SEARCHED:
            keys = by_length([bytes(r[0]) for r in a.collect()], sizes)
            return d.select("desc_ord").mapInPandas(_searcher(keys), PAIRS)
        algo = "index_nl"  # the same search, where contexts are dealt out as well
    spark = desc.sparkSession
    if bounds is None:
        parts = max(2, int(spark.conf.get("spark.sql.shuffle.partitions")))
        if algo == "sort_merge":  # a segment's pairs are all tested, so segments are many and small
            parts = max(parts, min(SEEN, cat.count(desc_ids) // 500))
        bounds = bounds_of(desc, parts)
    x, y = in_segments(a, d, bounds)
    if algo == "sort_merge":  # both sides sorted by segment, the range left to the join's residual
        y = y.withColumnRenamed("seg", "to")
        return x.hint("merge").join(y, (F.col("seg") == F.col("to")) & inside).select("anc_ord", "desc_ord")
    if algo == "index_nl":
        return x.groupBy("seg").cogroup(y.groupBy("seg")).applyInPandas(_lookup(sizes), PAIRS)
    if algo == "stack_merge":
        return _merged(x.select("seg", F.col("anc_ord").alias("ord"), F.lit(True).alias("is_anc")).union(y.select("seg", "desc_ord", F.lit(False))), sizes)
    raise ValueError(f"unknown algorithm {algo}")


def one_pass(nodes: DataFrame, cat: Catalog, anc_ids: set[int], desc_ids: set[int], bounds: list[bytes]) -> DataFrame:
    """stack_merge of nodes that hold both sides: they are made once and dealt out by segment, no table of either side is kept."""
    anc, desc = F.col("path_id").isin(sorted(anc_ids)), F.col("path_id").isin(sorted(desc_ids))
    role = F.explode(F.filter(F.array(F.when(anc, True), F.when(desc, False)), lambda x: x.isNotNull()))
    n = nodes.select("ord", role.alias("is_anc")).withColumn("_at", segment(F.col("ord"), bounds))
    n = n.withColumn("_to", F.when(F.col("is_anc"), segment(dewey.upper(F.col("ord")), bounds)).otherwise(F.col("_at")))
    n = n.select(F.explode(F.sequence("_at", "_to")).alias("seg"), "ord", "is_anc")
    return _merged(n, sorted({cat.rows[x].key_len for x in anc_ids}))


def _merged(both: DataFrame, sizes: list[int]) -> DataFrame:
    """Pairs of (seg, ord, is_anc). Keys travel in packed blocks, as neighbours differ in few bytes."""
    packed = both.select("seg", "ord", "is_anc").mapInArrow(_packed, "seg int, is_anc boolean, size int, block binary")
    return packed.repartition("seg").sortWithinPartitions("seg").mapInPandas(_unpacked(sizes), PAIRS)


def _packed(batches):
    """Keys of one segment, side and length as a block: sorted, each less the one before it byte by byte, column after column."""
    import zlib

    import pyarrow as pa
    import pyarrow.compute as pc

    def pack(held: list) -> pa.RecordBatch:
        t = pa.Table.from_batches(held).combine_chunks()
        seg, anc, size = t["seg"].to_numpy(), t["is_anc"].to_numpy().astype(bool), pc.binary_length(t["ord"]).to_numpy()
        order = np.lexsort((size, anc, seg))
        seg, anc, size = seg[order], anc[order], size[order]
        keys = t["ord"].cast(pa.large_binary()).combine_chunks()
        keys = pa.concat_arrays(keys.chunks) if isinstance(keys, pa.ChunkedArray) else keys
        keys = keys.take(pa.array(order))
        offsets, data = np.frombuffer(keys.buffers()[1], np.int64)[keys.offset :], memoryview(keys.buffers()[2])
        cuts = [0, *(np.flatnonzero((np.diff(seg) != 0) | (anc[1:] != anc[:-1]) | (np.diff(size) != 0)) + 1).tolist(), len(seg)]
        out = []
        for lo, hi in zip(cuts, cuts[1:], strict=False):
            n = int(size[lo])
            some = np.sort(np.frombuffer(data[offsets[lo] : offsets[hi]], f"S{n}")).view(np.uint8).reshape(-1, n)
            some = np.concatenate([some[:1], some[1:] - some[:-1]])
            out.append((int(seg[lo]), bool(anc[lo]), n, zlib.compress(some.T.tobytes(), 1)))
        c = list(zip(*out, strict=True))
        return pa.RecordBatch.from_arrays([pa.array(c[0], pa.int32()), pa.array(c[1], pa.bool_()), pa.array(c[2], pa.int32()), pa.array(c[3], pa.binary())], ["seg", "is_anc", "size", "block"])

    held, n = [], 0
    for b in batches:
        if b.num_rows:
            held.append(b)
            n += b.num_rows
        if n >= PACKED:
            yield pack(held)
            held, n = [], 0
    if held:
        yield pack(held)


def _unpacked(sizes: list[int]):
    """Blocks, sorted by segment, back to keys in order, and the stack's pass over them."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import zlib

        def done(blocks: list[tuple]) -> Iterator[pd.DataFrame]:
            keys, anc = [], []
            for is_anc, n, block in sorted(blocks, key=lambda x: not x[0]):  # contexts first, where keys are equal
                some = np.frombuffer(zlib.decompress(block), np.uint8).reshape(n, -1).T
                raw = np.cumsum(some, axis=0, dtype=np.uint8).tobytes()
                keys += [raw[i : i + n] for i in range(0, len(raw), n)]
                anc.append(np.full(len(some), is_anc))
            every = np.empty(len(keys), dtype=object)
            every[:] = keys
            order = np.argsort(every, kind="stable")
            every, is_anc = every[order], np.concatenate(anc)[order]
            rows = (pd.DataFrame({"ord": every[i : i + SEEN], "is_anc": is_anc[i : i + SEEN]}) for i in range(0, len(every), SEEN))
            yield from _stack(sizes)(rows)

        now, held = None, []
        for b in batches:
            for seg, is_anc, n, block in zip(b["seg"].tolist(), b["is_anc"].tolist(), b["size"].tolist(), b["block"], strict=True):
                if held and seg != now:
                    yield from done(held)
                    held = []
                now = seg
                held.append((is_anc, n, block))
        if held:
            yield from done(held)

    return run


def fixed(keys: list[bytes], size: int) -> np.ndarray:
    """Keys cut to one length, as an array that compares byte by byte."""
    return np.frombuffer(b"".join(k[:size] for k in keys), f"S{size}")


def by_length(keys: list[bytes], sizes: list[int]) -> dict[int, np.ndarray]:
    """Sorted keys of each length."""
    return {n: np.sort(fixed(some, n)) for n in sizes if (some := [k for k in keys if len(k) == n])}


def _named(codes: np.ndarray, size: int) -> list[bytes]:
    """The keys behind fixed codes; numpy drops zero bytes at the end of its own."""
    return [bytes(k).ljust(size, b"\0") for k in codes.tolist()]


def _searcher(keys: dict[int, np.ndarray]):
    """Each node's containers by one binary search a length, for whole batches."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            every = np.array([bytes(x) for x in b["desc_ord"]], dtype=object)
            long = np.array([len(x) for x in every])
            for n, some in keys.items():
                below = every[long > n]
                if not len(below):
                    continue
                cut = fixed(below.tolist(), n)
                at = np.minimum(np.searchsorted(some, cut), len(some) - 1)
                hit = some[at] == cut
                yield pd.DataFrame({"anc_ord": _named(cut[hit], n), "desc_ord": below[hit]})

    return run


def _lookup(sizes: list[int]):
    """For each context of a segment its range of the segment's sorted keys, by two binary searches."""

    def run(anc: pd.DataFrame, desc: pd.DataFrame) -> pd.DataFrame:
        out = []
        keys = sorted(map(bytes, desc["desc_ord"]))
        for n, some in by_length([bytes(x) for x in anc["anc_ord"]], sizes).items():
            below = np.array([k for k in keys if len(k) > n], dtype=object)
            if not len(below):
                continue
            cut = fixed(below.tolist(), n)
            lo, hi = np.searchsorted(cut, some, "left"), np.searchsorted(cut, some, "right")
            count = hi - lo
            first = np.repeat(lo - (np.cumsum(count) - count), count)
            out.append(pd.DataFrame({"anc_ord": np.repeat(np.array(_named(some, n), dtype=object), count), "desc_ord": below[first + np.arange(int(count.sum()))]}))
        return pd.concat(out, ignore_index=True) if out else pd.DataFrame({"anc_ord": [], "desc_ord": []}, dtype=object)

    return run


def _stack(sizes: list[int]):
    """One pass over rows sorted by key: of each length the context last seen is open; a node belongs to those whose key it begins with."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        open_: dict[int, bytes] = {}
        for b in batches:
            keys = np.array([bytes(x) for x in b["ord"]], dtype=object)
            if not len(keys):
                continue
            long, is_anc = np.array([len(k) for k in keys]), b["is_anc"].to_numpy(bool)
            place = np.arange(len(keys))
            for n in sizes:
                own = is_anc & (long == n)
                last = np.maximum.accumulate(np.where(own, place, -1))
                below = np.flatnonzero(~is_anc & (long > n))
                before = open_.get(n)
                if len(below):
                    cut = fixed(keys[below].tolist(), n)
                    got = [keys[i] if i >= 0 else before for i in last[below].tolist()]
                    hit = np.array([g is not None for g in got])
                    at = below[hit]
                    named = [g for g in got if g is not None]
                    same = fixed(named, n) == cut[hit] if len(named) else np.zeros(0, bool)
                    yield pd.DataFrame({"anc_ord": [g for g, s in zip(named, same, strict=True) if s], "desc_ord": keys[at[same]]})
                if own.any():
                    open_[n] = keys[np.flatnonzero(own)[-1]]

    return run
