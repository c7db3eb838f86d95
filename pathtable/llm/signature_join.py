"""N-gram Jaccard join by signature trees, exact, over sets of word shingles.

Sets. A document's set holds the hashes of its distinct five-word shingles. Documents with equal words in equal order form a class,
which is known by a 64-bit digest of its words, and only classes are compared.

Where trees meet. Under one fixed order of shingles (frequent ones last), two sets as similar as asked share a shingle
among the first n - ceil(t n) + 1 of each. Shingles and classes are dealt by shingle, in packed arrays; a run of one shingle gives a
unit, a list of classes that have to be compared. Equal lists are one unit. A long run is cut into blocks by size; in the first
round only neighbouring blocks meet, in the second all blocks that still lie in different components and in a range of sizes.

The tree. A unit's classes are leaves in order of size; inner nodes hold the union of their token bitmaps and their
range of sizes. A dual walk over pairs of nodes drops a pair when even the largest possible overlap (sizes less the bits that
the other side lacks) is too small. Bitmaps are as wide as their sets ask for; sets of two widths meet at the narrower one, in a tree
for each width, so that no large set is folded onto a small one. Leaf pairs that survive are candidates.

Links. In two rounds units name only a spanning forest of their candidates between different components, the most similar ones by
their bounds first; these are verified on the whole sets and joined into components. The first of these rounds takes a
quarter of the units, which connects most groups already. In a last round each unit that still holds several components names all
candidates between them, which are verified in turn. So every pair is either compared in full, ruled out by its bound, or already
connected.

Defined cases: documents without words have an empty set and link with nothing; with fewer than five words the whole sequence
is the one shingle; every row is a node, also where ids repeat; rows with a null id are nodes without a name, and a component
of such rows only has a null id; an empty table gives an empty table.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathtable.llm import hashing
from pathtable.llm.arrays import distinct_of, grouped, pack, unpack, widest
from pathtable.llm.common import durable
from pathtable.llm.hashing import utf8

#: Words of a shingle; similarity in percent.
WORDS, PERCENT = 5, 80
#: Shingles that stand last in the order: the most frequent ones, at most HEAVY, each in HEAVY_LEAST documents or more.
HEAVY, HEAVY_LEAST = 20_000, 32
#: Documents of a block of a run; leaves of a node pair that are compared at once.
BLOCK, LEAVES = 1024, 64
#: Bytes of text to a shard of shingles; bytes of text that are handled at once.
SHARD, AT_ONCE = 12_000_000, 4_000_000


def shingle_sets(texts: list[str | bytes | None]) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    return hashing.shingle_sets(texts, WORDS)


def shingles(text: str | None) -> np.ndarray:
    return shingle_sets([text])[0]


def normal(text: str | bytes | None) -> bytes:
    """A text's words in small letters with single blanks."""
    return b" ".join(utf8(text).lower().split())


def digest(words: bytes) -> int:
    return int.from_bytes(hashlib.blake2b(words, digest_size=8).digest(), "little", signed=True)


def needed(a, b):
    """Least overlap of two sizes that reaches the similarity: p (a + b) / (100 + p), rounded up."""
    return -(-PERCENT * (a + b) // (100 + PERCENT))


class Order:
    """The fixed order of shingles: light ones by hash, then the heavy ones given, the most frequent last."""

    def __init__(self, heavy: np.ndarray):
        self.rank = np.argsort(heavy, kind="stable")
        self.sorted = heavy[self.rank]

    def prefix(self, h: np.ndarray) -> np.ndarray:
        """The first n - ceil(t n) + 1 shingles of a set sorted by hash."""
        keep = len(h) - -(-PERCENT * len(h) // 100) + 1
        if not len(self.sorted):
            return h[:keep]
        at = np.minimum(np.searchsorted(self.sorted, h), len(self.sorted) - 1)
        loud = self.sorted[at] == h
        light = h[~loud]
        if len(light) >= keep:
            return light[:keep]
        return np.concatenate((light, h[loud][np.argsort(self.rank[at[loud]], kind="stable")]))[:keep]


def width(n: int) -> int:
    """Bits of a set's bitmap: a power of two, four for each token or more."""
    return max(64, 1 << int(4 * max(1, n) - 1).bit_length())


def bitmap(h: np.ndarray, bits: int) -> np.ndarray:
    on = np.zeros(bits, bool)
    on[((h >> np.uint64(7)) & np.uint64(bits - 1)).astype(np.intp)] = True
    return np.packbits(on, bitorder="little")


class SignatureTree:
    """Leaves in order of size; each level halves the nodes. A node has the union of its bitmaps and its sizes' range."""

    def __init__(self, sizes: np.ndarray, maps: np.ndarray):
        spare = sizes - np.bitwise_count(maps).sum(1, dtype=np.int64)  # tokens beyond the bits that are set
        self.levels = [(maps, sizes, sizes, spare)]
        top = self._merge(*self.levels[0], LEAVES)
        self.levels.append(top)
        while len(top[0]) > 1:
            top = self._merge(*top, 2)
            self.levels.append(top)

    @staticmethod
    def _merge(m, lo, hi, spare, k):
        at = np.arange(0, len(m), k)
        return np.bitwise_or.reduceat(m, at, 0), np.minimum.reduceat(lo, at), np.maximum.reduceat(hi, at), np.maximum.reduceat(spare, at)

    def pairs(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Candidate leaf pairs a < b, and the largest possible overlap of each."""
        walk = [(len(self.levels) - 1, 0, 0)]
        while walk:
            level, i, j = walk.pop()
            if not self._may(level, i, j):
                continue
            if level == 1:
                yield from self._leaves(i, j)
                continue
            n = len(self.levels[level - 1][0])
            left = [x for x in (2 * i, 2 * i + 1) if x < n]
            right = [x for x in (2 * j, 2 * j + 1) if x < n]
            walk += [(level - 1, a, b) for a in left for b in right if a <= b]

    def _may(self, level: int, i: int, j: int) -> bool:
        m, lo, hi, spare = self.levels[level]
        if min(hi[i], hi[j]) * 100 < max(lo[i], lo[j]) * PERCENT:
            return False
        if i == j:
            return True
        # shared tokens stand in bits that both unions have; a bit may stand for as many more as a set has tokens to spare
        most = min(int(hi[i]), int(hi[j]), int(np.bitwise_count(m[i] & m[j]).sum()) + int(min(spare[i], spare[j])))
        return most >= needed(int(lo[i]), int(lo[j]))

    def _leaves(self, i, j):
        m, n, _, _ = self.levels[0]
        a0, b0 = i * LEAVES, j * LEAVES
        a, b = slice(a0, a0 + LEAVES), slice(b0, b0 + LEAVES)
        lacks = lambda x, y: np.bitwise_count(x[:, None, :] & ~y[None, :, :]).sum(2, dtype=np.int64)
        na, nb = n[a][:, None], n[b][None, :]
        can = np.minimum(na, nb) * 100 >= np.maximum(na, nb) * PERCENT
        if i == j:
            can &= np.arange(a0, a0 + can.shape[0])[:, None] < np.arange(b0, b0 + can.shape[1])[None, :]
        if not can.any():
            return
        most = np.minimum(na - lacks(m[a], m[b]), nb - lacks(m[b], m[a]).T)
        can &= most >= needed(na, nb)
        x, y = np.nonzero(can)
        if len(x):
            yield x + a0, y + b0, most[x, y]


def unit_pairs(nodes: np.ndarray, sizes: np.ndarray, maps: list[bytes], comps: np.ndarray, forest: bool) -> list[tuple[int, int]]:
    """Candidates of a unit between different components: a spanning forest of them, or all."""
    order = np.lexsort((nodes, sizes))
    nodes, sizes, comps = nodes[order], sizes[order].astype(np.int64), comps[order]
    widths = np.array([width(int(n)) for n in sizes])
    found: list[tuple[np.ndarray, ...]] = []
    for bits in np.unique(widths).tolist():
        own = np.flatnonzero(widths == bits)
        # wider sets that are near enough in size fold onto this width; two of them meet at their own
        pick = np.flatnonzero((widths >= bits) & (sizes >= sizes[own[0]]) & (sizes * PERCENT <= 100 * sizes[own[-1]]))
        if len(pick) < 2:
            continue
        rows = []
        for k in pick:
            m = np.frombuffer(maps[order[k]], np.uint64)
            while len(m) * 64 > bits:
                m = m[: len(m) // 2] | m[len(m) // 2 :]
            rows.append(m)
        for x, y, most in SignatureTree(sizes[pick], np.stack(rows)).pairs():
            x, y = pick[x], pick[y]
            some = (comps[x] != comps[y]) & ((widths[x] == bits) | (widths[y] == bits))
            if some.any():
                found.append((x[some], y[some], most[some]))
    if not found:
        return []
    x, y, most = (np.concatenate(f) for f in zip(*found, strict=True))
    a, b = np.minimum(nodes[x], nodes[y]), np.maximum(nodes[x], nodes[y])
    if not forest:
        return list(zip(a.tolist(), b.tolist(), strict=True))
    root: dict[int, int] = {}

    def find(x):
        while (up := root.get(x, x)) != x:
            root[x] = root.get(up, up)
            x = up
        return x

    out: list[tuple[int, int]] = []
    # the likeliest pairs first, in one order for all units, so that overlapping units name the same ones
    likely = most / (sizes[x] + sizes[y] - most)
    left = len(np.unique(comps)) - 1
    for k in np.lexsort((b, a, -likely)).tolist():
        p, q = find(int(comps[x[k]])), find(int(comps[y[k]]))
        if p != q:
            root[p] = q
            out.append((int(a[k]), int(b[k])))
            left -= 1
            if not left:
                break
    return out


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component) of all nodes of an edge list, by alternating stars; the component is the smallest node."""
    e = durable(edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct())
    while True:
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        # large star: neighbours above a node go to the least of its neighbourhood
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        # small star: a node and its neighbours below go to the least of them
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        after = durable(small)
        same = e.exceptAll(after).isEmpty() and after.exceptAll(e).isEmpty()
        e = after
        if same:
            tops = e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
            return e.groupBy("u").agg(F.min("v").alias("component")).select(F.col("u").alias("node"), "component").union(tops)


def _parts(b: pd.DataFrame, column: str) -> Iterator[pd.DataFrame]:
    """A batch's rows in parts of some AT_ONCE bytes or characters."""
    sizes = b[column].map(lambda t: len(t) if isinstance(t, (str, bytes)) else 0).to_numpy(np.int64)
    cut = np.flatnonzero(np.diff(np.cumsum(sizes + 64) // AT_ONCE)) + 1
    for lo, hi in zip([0, *cut], [*cut, len(b)], strict=True):
        yield b.iloc[lo:hi]


def _runs(rows: list[bytes]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(classes, sizes) in order of size of each shingle of a shard that two classes or more share."""
    got = [unpack(r) for r in rows]  # shingles in order, each one's document; the documents' classes and sizes
    at = np.cumsum([0, *(len(g[2]) for g in got)])
    nodes, doc = distinct_of([g[2] for g in got])
    size = np.zeros(len(nodes), np.int64)
    size[doc] = np.concatenate([g[3] for g in got])
    h = np.concatenate([np.cumsum(g[0], dtype=np.uint64) for g in got])
    of = doc[np.concatenate([at[k] + g[1].astype(np.int64) for k, g in enumerate(got)])]
    # only shingles that stand there twice go on
    order, number = grouped(h)
    many = np.bincount(number)[number] > 1
    order, number = order[many], number[many]
    of = of[order]
    order = np.lexsort((of, size[of], number))
    number, of = number[order], of[order]
    new = np.append(True, (np.diff(number) != 0) | (np.diff(of) != 0))[: len(of)]
    number, of = number[new], of[new]
    edge = np.append(np.flatnonzero(np.append(True, np.diff(number) != 0)[: len(of)]), len(of)).tolist()
    for lo, hi in zip(edge, edge[1:], strict=False):
        if hi - lo > 1:
            yield nodes[of[lo:hi]].view(np.int64), size[of[lo:hi]]


#: Kinds of units: compared in both rounds, neighbouring blocks for the first, blocks of a long run for the second.
UNIT, CHAIN, LONG = range(3)
UNITS = "kind byte, unit binary, block int, members array<long>, lo long, hi long"


def _units(rows: list[bytes], block: int) -> pd.DataFrame:
    out, seen = [], set()

    def put(kind: int, number: int, unit: bytes | None, nodes: np.ndarray, sizes: np.ndarray):
        members = np.sort(nodes)
        name = hashlib.blake2b(members.tobytes(), digest_size=16).digest() if unit is None else unit
        if (kind, name, number) not in seen:
            seen.add((kind, name, number))
            out.append((kind, name, number, members, int(sizes[0]), int(sizes[-1])))

    for nodes, sizes in _runs(rows):
        # sizes are in order: a gap wider than the similarity allows parts the run
        cuts = np.flatnonzero(sizes[1:] * PERCENT > sizes[:-1] * 100) + 1
        for lo, hi in zip([0, *cuts], [*cuts, len(sizes)], strict=True):
            if hi - lo < 2:
                continue
            if hi - lo <= 2 * block:
                put(UNIT, 0, None, nodes[lo:hi], sizes[lo:hi])
                continue
            run = hashlib.blake2b(np.sort(nodes[lo:hi]).tobytes(), digest_size=16).digest()
            for k in range(lo, hi, block):
                put(LONG, (k - lo) // block, run, nodes[k : min(k + block, hi)], sizes[k : min(k + block, hi)])
                if k + block < hi:
                    put(CHAIN, 0, None, nodes[k : min(k + 2 * block, hi)], sizes[k : min(k + 2 * block, hi)])
    return pd.DataFrame(out, columns=["kind", "unit", "block", "members", "lo", "hi"])


def linked(docs: DataFrame, id_col: str = "doc_id", text: str = "text", block: int = BLOCK, shard_bytes: int = SHARD) -> tuple[DataFrame, DataFrame]:
    """(members, edges): (doc_id, n, node) of every row, verified links between nodes. A node is a class; without words it is null."""
    d = docs.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{text}`").alias("text"))
    shards = max(1, -(-(d.select(F.sum(F.octet_length("text"))).first()[0] or 0) // shard_bytes))

    def sets(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for part in _parts(b, "text"):
                raws = [normal(t) for t in part["text"]]
                hs = shingle_sets(raws)
                rows = pd.DataFrame({"id": part["id"].astype("Int64"), "n": [len(h) for h in hs], "node": pd.array([digest(r) if r else None for r in raws], "Int64"), "heavy": pd.array([None] * len(hs), "Int64"), "df": 0})
                every = np.sort(np.concatenate(hs)) if hs else np.zeros(0, np.uint64)
                first = np.flatnonzero(np.append(True, every[1:] != every[:-1])[: len(every)])
                df = np.diff(np.append(first, len(every)))
                many = df >= 4
                heavy = pd.DataFrame({"id": pd.array([None] * int(many.sum()), "Int64"), "n": 0, "node": pd.array([None] * int(many.sum()), "Int64"), "heavy": pd.array(every[first[many]].view(np.int64), "Int64"), "df": df[many]})
                yield pd.concat([rows, heavy], ignore_index=True) if len(heavy) else rows

    first = durable(d.mapInPandas(sets, "id long, n long, node long, heavy long, df long"))
    # the most frequent shingles, a bounded list; it only orders the prefixes
    heavy = first.where(F.col("heavy").isNotNull()).groupBy("heavy").agg(F.sum("df").alias("df")).where(F.col("df") >= HEAVY_LEAST).orderBy(F.desc("df"), "heavy").limit(HEAVY).collect()
    order = Order(np.array([r["heavy"] for r in heavy[::-1]], np.int64).view(np.uint64))

    def postings(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """For each part of a task's rows and shard: shingles and their classes in a packed array; and a bitmap for each class."""
        seen: set[int] = set()
        edges = (np.arange(shards + 1).astype(object) * (1 << 64) // shards)[1:-1].astype(np.uint64)
        for b in batches:
            for part in _parts(b, "text"):
                raws = {}
                for t in part["text"]:
                    r = normal(t)
                    if r and (k := digest(r)) not in seen:
                        seen.add(k)
                        raws[k] = r
                if not raws:
                    continue
                hs = shingle_sets(list(raws.values()))
                n = np.array([len(h) for h in hs], np.int64)
                ps = [order.prefix(h) for h in hs]
                h, doc = np.concatenate(ps), np.repeat(np.arange(len(ps)), [len(p) for p in ps])
                by, _ = grouped(h)
                h, doc = h[by], doc[by]
                cut = [0, *np.searchsorted(h, edges).tolist(), len(h)]
                keys = np.array(list(raws), np.int64)
                rows = []
                for s, (lo, hi) in enumerate(zip(cut, cut[1:], strict=False)):
                    if hi > lo:
                        own, at = np.unique(doc[lo:hi], return_inverse=True)
                        own = own[np.argsort(keys[own].view(np.uint64))]  # classes in order
                        back = np.zeros(len(keys), np.int64)
                        back[own] = np.arange(len(own))
                        rows.append((s, pack(np.diff(h[lo:hi], prepend=np.uint64(0)), widest(back[doc[lo:hi]]), keys[own].view(np.uint64), widest(n[own]))))
                yield pd.DataFrame({"shard": [r[0] for r in rows], "data": [r[1] for r in rows]}).assign(node=None, n=None, bits=None)
                maps = [bitmap(x, width(len(x))).tobytes() for x in hs]
                yield pd.DataFrame({"shard": None, "data": None, "node": keys, "n": n, "bits": maps})

    posted = durable(d.mapInPandas(postings, "shard int, data binary, node long, n long, bits binary"))
    # copies in several tasks have given equal rows
    maps = posted.where(F.col("node").isNotNull()).select("node", "n", "bits")

    def shard_units(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[bytes] = []
        now = None
        for b in batches:
            for s, data in zip(b["shard"], b["data"], strict=True):
                if s != now and held:
                    yield _units(held, block)
                    held = []
                now = s
                held.append(bytes(data))
        if held:
            yield _units(held, block)

    units = posted.where(F.col("shard").isNotNull()).select("shard", "data").repartition(shards, "shard").sortWithinPartitions("shard").mapInPandas(shard_units, UNITS)
    units = durable(units.dropDuplicates(["kind", "unit", "block"]))
    placed = units.select("kind", "unit", "block", "lo", "hi", F.explode("members").alias("node"))
    # the bitmaps of classes that have to be compared, once each
    light = durable(maps.join(placed.select("node").distinct(), "node", "left_semi").dropDuplicates(["node"]))

    def candidates(rows: DataFrame, forest: bool) -> DataFrame:
        """Pairs of the units' (unit, node, comp)."""

        def of(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            """Sorted by unit; a unit may go on in the next batch."""
            tail: pd.DataFrame | None = None

            def found(g: pd.DataFrame) -> Iterator[pd.DataFrame]:
                unit = g["unit"].to_numpy()
                cut = [0, *(np.flatnonzero(unit[1:] != unit[:-1]) + 1).tolist(), len(g)]
                node, n, comp, bits = g["node"].to_numpy(np.int64), g["n"].to_numpy(np.int64), g["comp"].to_numpy(np.int64), g["bits"].tolist()
                got = {p for lo, hi in zip(cut, cut[1:], strict=False) if hi - lo > 1 for p in unit_pairs(node[lo:hi], n[lo:hi], bits[lo:hi], comp[lo:hi], forest)}
                yield pd.DataFrame(sorted(got), columns=["a", "b"], dtype=np.int64)

            for b in batches:
                g = b if tail is None else pd.concat([tail, b], ignore_index=True)
                if not len(g):
                    continue
                last = len(g) - int(np.argmax((g["unit"] != g["unit"].iat[-1]).to_numpy()[::-1])) if g["unit"].iat[0] != g["unit"].iat[-1] else 0
                if last:
                    yield from found(g.iloc[:last])
                tail = g.iloc[last:]
            if tail is not None and len(tail):
                yield from found(tail)

        rows = rows.join(light, "node").select("unit", "node", "n", "comp", "bits")
        return rows.repartition("unit").sortWithinPartitions("unit").mapInPandas(of, "a long, b long").distinct()

    def packed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import zstandard

        z = zstandard.ZstdCompressor(level=3)
        seen: set[int] = set()
        for b in batches:
            out = []
            for t in b["text"]:
                r = normal(t)
                if r and (k := digest(r)) not in seen:
                    seen.add(k)
                    out.append((k, z.compress(r)))
            yield pd.DataFrame(out, columns=["node", "words"])

    def verified(pairs: DataFrame) -> DataFrame:
        """The pairs that are as similar as asked, by the whole sets of their classes' words."""

        def check(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            import zstandard

            z = zstandard.ZstdDecompressor()
            for b in batches:
                for part in _parts(b, "x"):
                    keep = []
                    sets_ = shingle_sets([z.decompress(w) for w in [*part["x"], *part["y"]]])
                    for p, q in zip(sets_[: len(part)], sets_[len(part) :], strict=True):
                        both = np.sort(np.concatenate((p, q)))
                        both = int((both[1:] == both[:-1]).sum())
                        keep.append(100 * both >= PERCENT * (len(p) + len(q) - both))
                    yield part.loc[keep, ["a", "b"]]

        asked = pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()
        words = d.mapInPandas(packed, "node long, words binary").join(asked, "node", "left_semi").dropDuplicates(["node"])
        words = durable(words)
        left, right = words.select(F.col("node").alias("a"), F.col("words").alias("x")), words.select(F.col("node").alias("b"), F.col("words").alias("y"))
        return pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y").mapInPandas(check, "a long, b long").distinct()

    def in_components(kinds: tuple[int, ...], comps: DataFrame | None) -> DataFrame:
        rows = placed.where(F.col("kind").isin(*kinds))
        if comps is None:
            return rows.withColumn("comp", F.col("node"))
        return rows.join(comps, "node", "left").withColumn("comp", F.coalesce("component", "node")).drop("component")

    def open_units(rows: DataFrame) -> DataFrame:
        """Units whose classes are not all connected; the others have nothing left to say."""
        return rows.groupBy("unit").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("unit")

    # a quarter of the units by their names, then all that are still open
    quarter = F.conv(F.substring(F.hex("unit"), 1, 2), 16, 10).cast("int") % 4 == 0
    pairs = durable(candidates(in_components((UNIT, CHAIN), None).where(quarter).select("unit", "node", "comp"), True))
    edges = durable(verified(pairs))
    comps = durable(components(edges))
    rows = in_components((UNIT, CHAIN), comps)
    more = durable(candidates(rows.join(open_units(rows), "unit", "left_semi").select("unit", "node", "comp"), True).join(pairs, ["a", "b"], "left_anti"))
    pairs = pairs.union(more)
    edges = durable(edges.union(verified(more)))
    comps = durable(components(edges))

    rows = durable(in_components((UNIT, LONG), comps))
    spans = rows.groupBy("kind", "unit", "block").agg(F.min("comp").alias("c_lo"), F.max("comp").alias("c_hi"), F.first("lo").alias("lo"), F.first("hi").alias("hi"))
    open_ = spans.where((F.col("kind") == UNIT) & (F.col("c_lo") < F.col("c_hi"))).select(F.col("unit"), F.lit(0).alias("block"), F.col("unit").alias("meet"))
    # two blocks of a long run meet unless all of both is one component
    x, y = (spans.where(F.col("kind") == LONG).select("unit", *[F.col(c).alias(f"{c}_{k}") for c in ("block", "c_lo", "c_hi", "lo", "hi")]) for k in "xy")
    two = x.join(y, "unit").where("block_x <= block_y and not (c_lo_x = c_hi_x and c_lo_y = c_hi_y and c_lo_x = c_lo_y)").where(F.col("lo_y") * PERCENT <= F.col("hi_x") * 100)
    two = two.select("unit", F.explode(F.array_distinct(F.array("block_x", "block_y"))).alias("block"), F.concat("unit", F.hex("block_x").cast("binary"), F.lit(b"|"), F.hex("block_y").cast("binary")).alias("meet"))
    again = rows.select("unit", "block", "node", "comp").join(open_.union(two), ["unit", "block"]).select(F.col("meet").alias("unit"), "node", "comp")
    rest = durable(candidates(again, False).join(pairs, ["a", "b"], "left_anti"))
    if not rest.isEmpty():
        edges = durable(edges.union(verified(rest)).distinct())
    return first.where(F.col("heavy").isNull()).select(F.col("id").alias("doc_id"), "n", "node"), edges


def join_report(docs: DataFrame, id_col: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """doc_id, n_shingles, component_id for each row of docs."""
    members, edges = linked(docs, id_col, text, **options)
    classes = members.where(F.col("node").isNotNull()).groupBy("node").agg(F.min("doc_id").alias("least"))
    comps = components(edges).withColumnRenamed("node", "linked")
    named = comps.join(classes, F.col("linked") == F.col("node")).select("linked", "component", "least")
    named = named.join(named.groupBy("component").agg(F.min("least").alias("component_id")), "component").select("linked", "component_id")
    classes = classes.join(named, F.col("node") == F.col("linked"), "left").select(F.col("node").alias("of"), F.coalesce("component_id", "least").alias("component_id"))
    m = members.join(classes, F.col("node") == F.col("of"), "left")
    return m.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows of docs whose id is the smallest of their component; of rows with one id, the first by text. Null ids stay."""
    got = join_report(docs, id_col, text)
    keep = got.where(F.col("doc_id") == F.col("component_id")).select(F.col("doc_id").alias("keep_id")).distinct()
    d = docs.join(keep, F.col(f"`{id_col}`") == F.col("keep_id")).drop("keep_id").dropDuplicates([id_col])
    return d.union(docs.where(F.col(f"`{id_col}`").isNull()).dropDuplicates())
