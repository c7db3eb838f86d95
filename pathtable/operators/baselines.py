"""Stand-ins for the methods compared with: joins for every step, one path table, walking a parsed document, pre/post intervals.

stepwise and path_table are options of the engine (Options.stepwise, Options.path_table). walk() evaluates a path on a tree of
Python objects, all axes and predicates, without dictionary or keys: the document walk, and the brute force of the tests.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pathtable.functions import dewey
from pathtable.operators.engine import Engine, Options
from pathtable.operators.structural import bounds_of, containers, segment
from pathtable.plans.xpath import Bool, Path, Step, parse
from pathtable.sources.store import Store, stored
from pathtable.sources.tables import checkpoint_folder, tidy

#: Ranks of one bin of an interval join: all contexts and nodes of a bin are compared.
BIN = 512


def stepwise(store: Store, path: str) -> DataFrame:
    """One containment join for each step; the dictionary is used for nothing but key lengths."""
    return Engine(store, Options.stepwise()).select(path).df


def path_table(store: Store, path: str) -> DataFrame:
    """One table with a path index: exact paths by the index, wildcards and // by joins."""
    return Engine(store, Options.path_table()).select(path).df


def prepost(store: Store, *tags: str, keys: bool = True) -> DataFrame:
    """(tag, depth, pre, post, and ord if keys): interval labels instead of order keys for the nodes with some tags (none named: all). pre is
    the rank among all nodes in key order, post follows from the number of nodes below. What is ranked are stretches of nodes."""
    cat, spark = store.catalog, store.spark
    tags = sorted(tags or cat.by_tag)
    inner = {i for i in cat.ids(lambda r: r.tag in tags and r.tag not in store.whole) if cat.below(i)}
    own = keys or bool(inner)
    folder = f"{checkpoint_folder(spark)}/prepost-{uuid.uuid4().hex}"
    d = stored(spark, lambda: store.stretches(tags, own), f"{folder}/stretches")
    with tidy(spark):
        bounds = bounds_of(d, max(2, int(spark.conf.get("spark.sql.shuffle.partitions"))))
    before = lambda w, by: F.coalesce(F.sum(by).over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    s = d.withColumn("_s", segment(F.col("ord"), bounds))
    sums = s.groupBy("_s").agg(F.sum("weight").alias("_n"))  # a row a segment
    sums = sums.select(F.col("_s").alias("_t"), before(Window.orderBy("_s"), "_n").alias("_b"))
    s = s.select("_s", "depth", "base", "marks", before(Window.partitionBy("_s").orderBy("ord"), "weight").alias("_h"))
    s = s.join(F.broadcast(sums), F.col("_s") == F.col("_t")).select((F.col("_b") + F.col("_h") - F.col("base")).alias("_b"), F.col("depth").alias("_d"), F.inline("marks"))
    n = s.select("tag", (F.col("_d") + F.col("levels")).alias("depth"), (F.col("_b") + F.col("at")).alias("pre"), "below", *(["ord"] if own else []))
    if inner:  # what is below a node in other stretches than its own
        lens = {x: sorted({cat.rows[a].key_len for a in cat.ancestors(x) if a in inner}) for x in cat.rows}
        lens = {x: v for x, v in lens.items() if v}
        more = containers(store.among(d, set(lens)).select("ord", "path_id", "weight"), lens, "_up").groupBy("_up").agg(F.sum("weight").alias("_more"))
        n = n.join(more, F.col("ord") == F.col("_up"), "left").withColumn("below", F.when(F.element_at(F.array(*[F.lit(t in store.whole) for t in tags]), F.col("tag") + 1), F.col("below")).otherwise(F.col("below") + F.coalesce("_more", F.lit(0))))
    named = F.element_at(F.array(*[F.lit(t) for t in tags]), F.col("tag") + 1).alias("tag")
    out = n.select(*(["ord"] if keys else []), named, "depth", "pre", (F.col("pre") + F.col("below") - F.col("depth") + 1).alias("post"))
    return stored(spark, lambda: out, f"{folder}/labels")


def prepost_pairs(labels: DataFrame, anc: str, desc: str) -> DataFrame:
    """Containment as intervals: pre greater, post smaller. Bins of pre keep it an equi join. Pairs of ord, or of pre if labels have no keys."""
    key = "ord" if "ord" in labels.columns else "pre"
    a = labels.where(F.col("tag") == anc).select(F.col(key).alias(f"anc_{key}"), F.col("pre").alias("p"), F.col("post").alias("q"), F.col("depth").alias("da"))
    last = F.col("q") + F.col("da") - 1  # pre of the last node below
    a = a.withColumn("last", last).withColumn("bin", F.explode(F.sequence(F.floor(F.col("p") / BIN), F.floor(F.col("last") / BIN))))
    d = labels.where(F.col("tag") == desc).select(F.col(key).alias(f"desc_{key}"), F.col("pre").alias("r"), F.floor(F.col("pre") / BIN).alias("bin"))
    return a.join(d, "bin").where("r > p and r <= last").select(f"anc_{key}", f"desc_{key}")


def staircase(ctx: DataFrame, bounds: list[bytes]) -> DataFrame:
    """Contexts that no other one covers. In key order a context is covered if some earlier one's bound lies above it: a running maximum
    within segments, and the maxima of the segments before."""
    d = ctx.withColumn("_s", segment(F.col("ord"), bounds))
    tops = d.groupBy("_s").agg(F.max(dewey.upper(F.col("ord"))).alias("_m"))  # one row a segment
    before = Window.orderBy("_s").rowsBetween(Window.unboundedPreceding, -1)
    tops = tops.select(F.col("_s").alias("_t"), F.max("_m").over(before).alias("_m"))
    here = F.max(dewey.upper(F.col("ord"))).over(Window.partitionBy("_s").orderBy("ord").rowsBetween(Window.unboundedPreceding, -1))
    d = d.withColumn("_h", here).join(F.broadcast(tops), F.col("_s") == F.col("_t"))
    free = lambda c: F.col(c).isNull() | (F.col("ord") > F.col(c))
    return d.where(free("_h") & free("_m")).drop("_s", "_t", "_h", "_m")


class Node:
    """An element of a parsed document."""

    def __init__(self, tag: str, text: str | None, attrs: dict, up: Node | None):
        self.tag, self.text, self.attrs, self.up, self.kids = tag, text, attrs, up, []
        if up is not None:
            up.kids.append(self)

    def below(self) -> Iterator[Node]:
        for k in self.kids:
            yield k
            yield from k.below()

    def above(self) -> Iterator[Node]:
        n = self.up
        while n is not None and n.up is not None:  # the node above the root is no element
            yield n
            n = n.up


def tree_of_xml(text: str) -> Node:
    """The node above the root of an XML document."""
    import xml.etree.ElementTree as ET

    def grow(e, up):
        n = Node(e.tag, e.text, dict(e.attrib), up)
        for k in e:
            grow(k, n)

    top = Node("", None, {}, None)
    grow(ET.fromstring(text), top)
    return top


def tree_of_rows(rows) -> Node:
    """The node above the root of (depth, tag, text, attributes) in document order."""
    top = Node("", None, {}, None)
    open_ = [top]
    for depth, tag, text, attrs in rows:
        del open_[depth:]
        open_.append(Node(tag, text, attrs, open_[-1]))
    return top


def walk(top: Node, path: str | Path) -> list[Node]:
    """The nodes of a path in document order, each once."""
    p = parse(path) if isinstance(path, str) else path
    order = {id(n): k for k, n in enumerate(top.below())}

    def axis(n: Node, name: str) -> list[Node]:
        if name == "child":
            return n.kids
        if name == "descendant":
            return list(n.below())
        if name == "descendant-or-self":
            return [*([n] if n.up else []), *n.below()]
        if name == "self":
            return [n]
        if name == "parent":
            return list(n.above())[:1]
        if name == "ancestor":
            return list(n.above())
        if name == "ancestor-or-self":
            return [n, *n.above()]
        beside = n.up.kids if n.up else [n]
        k = next(i for i, x in enumerate(beside) if x is n)
        if name == "following-sibling":
            return beside[k + 1 :]
        if name == "preceding-sibling":
            return beside[:k]
        inside, above = {id(x) for x in n.below()}, {id(x) for x in n.above()}
        at = order[id(n)]
        if name == "following":
            return [x for x in top.below() if order[id(x)] > at and id(x) not in inside]
        return [x for x in top.below() if order[id(x)] < at and id(x) not in above]

    def steps(now: list[Node], some: tuple[Step, ...]) -> list[Node]:
        for s in some:
            got = {id(x): x for n in now for x in axis(n, s.axis) if s.test in ("*", x.tag)}
            now = [x for x in got.values() if all(holds(x, e) for e in s.preds)]
        return now

    def holds(n: Node, e) -> bool:
        if isinstance(e, Bool):
            got = [holds(n, x) for x in e.args]
            return not got[0] if e.op == "not" else all(got) if e.op == "and" else any(got)
        last = e.path.steps[-1]
        valued = last.axis in ("attribute", "text")
        ends = steps([n], e.path.steps[:-1] if valued else e.path.steps)
        if not valued and e.op is None:
            return bool(ends)
        return any(fits(x.attrs.get(last.test) if last.axis == "attribute" else x.text, e.op, e.value) for x in ends)

    def fits(v: str | None, op: str | None, want) -> bool:
        if v is None or op is None:
            return v is not None
        if isinstance(want, float):
            try:
                v = float(v)
            except ValueError:
                return False
        return {"=": v == want, "!=": v != want, "<": v < want, "<=": v <= want, ">": v > want, ">=": v >= want}[op]

    last = p.steps[-1]
    if last.axis in ("attribute", "text"):
        ends = steps([top], p.steps[:-1])
        out = [x for x in ends if (x.attrs.get(last.test) if last.axis == "attribute" else x.text) is not None]
    else:
        out = steps([top], p.steps)
    return sorted(out, key=lambda x: order[id(x)])


def dom(docs: DataFrame, id_col: str, xml_col: str, path: str) -> DataFrame:
    """(id, n): parse each document and walk it."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"id": b["id"], "n": [len(walk(tree_of_xml(x), path)) for x in b["xml"]]})

    return docs.select(F.col(id_col).alias("id"), F.col(xml_col).alias("xml")).mapInPandas(run, "id long, n long")


def dom_html(pages: DataFrame, id_col: str, html_col: str, path: str, policy: str) -> DataFrame:
    """(id, n) for lenient HTML."""
    from pathtable.sources.shred import parse_html

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            trees = [tree_of_rows((len(v), p.rpartition("/")[2], t, a) for v, p, t, a in parse_html(h, policy)) for h in b["html"]]
            yield pd.DataFrame({"id": b["id"], "n": [len(walk(t, path)) for t in trees]})

    return pages.select(F.col(id_col).alias("id"), F.col(html_col).alias("html")).mapInPandas(run, "id long, n long")
