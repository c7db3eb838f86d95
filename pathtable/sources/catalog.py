"""The path dictionary: every distinct root-to-node tag path with a small id, held on the driver and joined by broadcast.

Ids follow the paths in tree order, so the paths below one are a range of ids, and a tag's paths below it are found by halving.
The dictionary grows with the variety of paths, not with the nodes: some 200 bytes a path, no number of paths is refused.
"""

from __future__ import annotations

from bisect import bisect_right
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class PathRow:
    path_id: int
    path: str
    tag: str
    depth: int
    key_len: int
    n_rows: int


class Catalog:
    def __init__(self, rows: list[PathRow]):
        """rows in tree order: ids rise, and a path comes right before the paths below it."""
        self.rows = {r.path_id: r for r in rows}
        self.by_path = {r.path: r.path_id for r in rows}
        self.up = {r.path_id: self.by_path.get(r.path.rpartition("/")[0]) for r in rows}
        self.last = {i: i for i in self.rows}  # the last path below each
        for i in sorted(self.rows, reverse=True):
            p = self.up[i]
            if p is not None:
                self.last[p] = max(self.last[p], self.last[i])
        self.by_tag: dict[str, list[int]] = {}
        for i in sorted(self.rows):
            self.by_tag.setdefault(self.rows[i].tag, []).append(i)
        self.kids: dict[int | None, list[int]] = {}
        for i in sorted(self.rows):
            self.kids.setdefault(self.up[i], []).append(i)
        self._all = sorted(self.rows)

    def ids(self, test=lambda r: True) -> set[int]:
        return {i for i, r in self.rows.items() if test(r)}

    def parent(self, i: int) -> int | None:
        return self.up[i]

    def ancestors(self, i: int) -> list[int]:
        out, p = [], self.up[i]
        while p is not None:
            out.append(p)
            p = self.up[p]
        return out

    def below(self, i: int | None, tag: str = "*") -> list[int]:
        """The paths below a path (None: all) that end in a tag."""
        some = self._all if tag == "*" else self.by_tag.get(tag, [])
        return some if i is None else some[bisect_right(some, i) : bisect_right(some, self.last[i])]

    def is_prefix(self, a: int, d: int) -> bool:
        return a < d <= self.last[a]

    def recursive_tags(self, mode: str = "data") -> set[str]:
        """data: tags that occur twice in a path; graph: tags on a cycle of the parent-child tag graph."""
        if mode == "data":
            return {t for r in self.rows.values() for t in r.path.split("/") if t and r.path.split("/").count(t) > 1}
        edges: dict[str, set[str]] = {}
        for r in self.rows.values():
            s = r.path.split("/")[1:]
            for a, b in zip(s, s[1:], strict=False):
                edges.setdefault(a, set()).add(b)
        out = set()
        for t in edges:
            todo, seen = list(edges[t]), set()
            while todo:
                x = todo.pop()
                if x == t:
                    out.add(t)
                    break
                if x not in seen:
                    seen.add(x)
                    todo += edges.get(x, ())
        return out

    def nest_free(self, ids: set[int]) -> bool:
        """No path of the set is a proper prefix of another, so no two of its nodes can nest."""
        some = sorted(ids)
        return not any(self.is_prefix(a, b) for a, b in zip(some, some[1:], strict=False))

    def descendant_tags(self, ids: set[int]) -> set[str]:
        return {self.rows[d].tag for i in ids for d in self.below(i)}

    def pairs(self, anc: set[int], desc: set[int]) -> set[tuple[int, int]]:
        """(container path, contained path) between two sets."""
        return {(a, d) for d in desc for a in self.ancestors(d) if a in anc}

    def count(self, ids: set[int]) -> int:
        return sum(self.rows[i].n_rows for i in ids)

    def stats(self) -> dict:
        return {"elements": sum(r.n_rows for r in self.rows.values()), "paths": len(self.rows), "recursive": sorted(self.recursive_tags())}


def build(nodes: DataFrame) -> Catalog:
    """The dictionary of nodes with a path column."""
    found = nodes.groupBy("path").agg(F.count(F.lit(1)).alias("n"), F.min(F.octet_length("ord")).alias("lo"), F.max(F.octet_length("ord")).alias("hi")).collect()
    return catalog_of(found)


def catalog_of(found: list) -> Catalog:
    """The dictionary of (path, n, lo, hi): rows of each path, least and most bytes of their keys."""
    rows = []
    for i, r in enumerate(sorted(found, key=lambda r: r["path"].split("/")), 1):
        if r["lo"] != r["hi"]:
            raise ValueError(f"keys of {r['path']} have several lengths")
        rows.append(PathRow(i, r["path"], r["path"].rpartition("/")[2], r["path"].count("/"), r["lo"], r["n"]))
    return Catalog(rows)


def coded(nodes: DataFrame, cat: Catalog) -> DataFrame:
    """nodes with path_id, tag, depth and the parent's key in place of path; the dictionary is broadcast, a row a path."""
    known = [(r.path, i, r.tag, r.depth, cat.rows[cat.up[i]].key_len if cat.up[i] else 0) for i, r in cat.rows.items()]
    d = nodes.sparkSession.createDataFrame(known, "path string, path_id int, tag string, depth int, _len int")
    out = nodes.join(F.broadcast(d), "path").drop("path")
    return out.withColumn("parent", F.when(F.col("_len") > 0, F.substring(F.col("ord"), F.lit(1), F.col("_len")))).drop("_len")
