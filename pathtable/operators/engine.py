"""Evaluation of location paths over a shredded corpus.

The dictionary answers each fragment with pairs of path ids; a pair fixes at which key length the context of a result
stands, so each hop is an equi join on a truncated key. A path that the dictionary rules out reads no data.

Options choose between the variants: how paths are filtered (id lists, or a join with the dictionary by regular expression), when
duplicates go and results are sorted, whether a child step uses the stored parent key, whether runs of steps are answered as one
fragment or step by step, and whether nodes come from the element tables or from the global relation.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pathtable.functions import dewey
from pathtable.operators.structural import bounds_of, by_path, containers, lengths, segment
from pathtable.plans import ordering
from pathtable.plans.xpath import Bool, Compare, Fragment, Path, Step, fragment_pairs, parse, pattern, split
from pathtable.sources.store import Store


@dataclass(frozen=True)
class Options:
    path_filter: str = "idlist"  # idlist | join
    ordering: str = "semi"  # semi | exit | every_hop | late
    hint: str | None = None  # a join hint for the context side
    parent_column: bool = False  # child steps by the stored parent key
    steps: str = "fragments"  # fragments | single: one join for each step | exact: single unless the whole path is child steps with names
    relation: str = "element"  # element | global
    prune: bool = False  # contexts that another one covers go before a descendant step

    @classmethod
    def base(cls) -> Options:
        return cls(path_filter="join", ordering="late", parent_column=True)

    @classmethod
    def tuned(cls) -> Options:
        return cls(path_filter="idlist", ordering="exit")

    @classmethod
    def single_relation(cls) -> Options:
        return cls(relation="global")

    @classmethod
    def staircase(cls) -> Options:
        """The global relation, and pruned contexts."""
        return cls(relation="global", prune=True)

    @classmethod
    def stepwise(cls) -> Options:
        """A join for each step and nothing of the dictionary but key lengths."""
        return cls(steps="single")

    @classmethod
    def path_table(cls) -> Options:
        """One table with a path index: whole paths of names by the index, wildcards and // by joins."""
        return cls(steps="exact", relation="global")


class Result:
    """Nodes of a path. props says what is known of them: each once, in key order within a partition."""

    def __init__(self, df: DataFrame, ids: set[int], store: Store | None = None, props: ordering.Props | None = None):
        self.df, self.ids, self.store = df, ids, store
        self.props = props or ordering.Props(False, True, False)

    def ordered(self) -> DataFrame:
        """In document order, each node once; duplicates are only looked for where there can be some."""
        return (self.df if self.props.distinct else self.df.dropDuplicates(["ord"])).orderBy("ord")

    def head(self, n: int) -> DataFrame:
        return self.ordered().limit(n)

    def positions(self) -> DataFrame:
        """The nodes with their place in document order from 0 on (pos)."""
        return numbered(self.df if self.props.distinct else self.df.dropDuplicates(["ord"]), "pos")

    def iter_ordered(self, first: int | None = None):
        """Nodes in document order without a sort of them all: key segments are walked in order, each
        with a sort of its own, and no further than the nodes that are asked for."""
        df, k = self.df if self.props.distinct else self.df.dropDuplicates(["ord"]), 0
        cuts = [None, *self.store.bounds(df), None]
        for lo, hi in zip(cuts, cuts[1:], strict=False):
            part = df if lo is None else df.where(F.col("ord") >= F.lit(lo))
            part = part if hi is None else part.where(F.col("ord") < F.lit(hi))
            for r in part.sortWithinPartitions("ord").orderBy("ord").toLocalIterator():
                if first is not None and k >= first:
                    return
                k += 1
                yield r

    def union(self, other: Result) -> Result:
        return Result(self.df.unionByName(other.df).dropDuplicates(["ord"]), self.ids | other.ids)

    def intersect(self, other: Result) -> Result:
        return Result(self.df.join(other.df.select("ord"), "ord", "left_semi"), self.ids & other.ids)

    def except_(self, other: Result) -> Result:
        return Result(self.df.join(other.df.select("ord"), "ord", "left_anti"), self.ids)


def numbered(df: DataFrame, name: str, by: str | None = None) -> DataFrame:
    """df with numbers 0, 1, 2, ... in key order (of each value of by): places within key segments, and offsets from the segments' counts.

    Segments are cut by literal bounds, so that a row's number hangs on the data alone. Partition numbers would not do: df is evaluated
    twice, and adaptive planning may merge the partitions of one evaluation otherwise than those of the other.
    """
    bounds = bounds_of(df, max(2, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    t, own = df.withColumn("_s", segment(F.col("ord"), bounds)), [by] if by else []
    counts = t.groupBy(*own, "_s").agg(F.count(F.lit(1)).alias("_n"))  # a row a segment and value
    before = Window.partitionBy(*own).orderBy("_s").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.select(F.col("_s").alias("_t"), F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_b"), *[F.col(c).alias("_by") for c in own])
    place = F.row_number().over(Window.partitionBy(*own, "_s").orderBy("ord")).cast("long")
    same = F.col("_s") == F.col("_t")
    t = t.withColumn("_at", place).join(F.broadcast(counts), same & F.col(by).eqNullSafe(F.col("_by")) if by else same)
    return t.withColumn(name, F.col("_b") + F.col("_at") - 1).drop("_s", "_t", "_b", "_at", "_by")


class Engine:
    def __init__(self, store: Store, options: Options | None = None):
        self.options = options or Options()
        self.store = store.single() if self.options.relation == "global" else store
        self.cat = store.catalog

    # --- public ---------------------------------------------------------------------------------------------------

    def select(self, path: str | Path) -> Result:
        p = parse(path) if isinstance(path, str) else path
        if p.steps[-1].axis in ("attribute", "text"):
            owner = self._run(Path(p.steps[:-1], p.absolute))
            return Result(owner.df.where(self._value(p.steps[-1]).isNotNull()).withColumn("text", self._value(p.steps[-1])), owner.ids, self.store, owner.props)
        return self._run(p)

    def count(self, path: str) -> DataFrame:
        """n: one row, evaluated; no more than keys and paths are read where no value is tested."""
        p = parse(path)
        df = self.select(p).df if p.steps[-1].axis in ("attribute", "text") else self._run(p, narrow=True).df
        return df.agg(F.count(F.lit(1)).alias("n"))

    def known_count(self, path: str) -> DataFrame | None:
        """n from the dictionary alone, which knows each path's rows: for one downward fragment without predicates, else None."""
        p = parse(path)
        frs = split(p.steps)
        if not p.absolute or len(frs) > 1 or frs[0].kind != "down" or frs[0].preds:
            return None
        ids = {d for _, d in fragment_pairs(self.cat, {None}, frs[0])}
        return self.store.spark.range(1).select(F.lit(self.cat.count(ids)).cast("long").alias("n"))

    def exists(self, path: str) -> bool:
        return not self.select(path).df.isEmpty()

    def explain(self, path: str) -> dict:
        p, starts, out = parse(path), {None}, []
        frs = split(p.steps)
        for f in frs:
            ids = self._targets(starts, f)
            simple = all(s.axis in ("child", "descendant") for s in f.steps)
            out.append({"kind": f.kind, "steps": [(s.axis, s.test) for s in f.steps], "pattern": pattern(f.steps) if simple else None, "ids": sorted(ids), "predicates": len(f.preds), "recursive": not self.cat.nest_free(ids)})
            starts = ids
        stages = ordering.stage_plan([x["recursive"] for x in out], self.options.ordering)
        return {"fragments": out, "stages": stages, "n_joins": len(frs) - 1, "n_sorts": sum(s.sort for s in stages), "n_distincts": sum(s.distinct for s in stages), "dictionary_joins": len(frs) if self.options.path_filter == "join" else 0}

    # --- fragments ------------------------------------------------------------------------------------------------

    def _at(self, ids: set[int], f: Fragment | None = None, whole: tuple[Step, ...] | None = None, narrow: bool = False) -> DataFrame:
        """Candidates of a fragment. With path_filter join its anchor tables meet the dictionary, filtered by a regular expression over
        whole paths where the way from the root is plain, else over the end of them."""
        if self.options.path_filter != "join" or f is None:
            return self.store.narrow(ids) if narrow and not (f and self._values(f.preds)) else self.store.at(ids)
        test = f.steps[-1].test
        anchor = self.store.nodes if test == "*" else self.store.el(test)
        simple = lambda steps: all(s.axis in ("child", "descendant") for s in steps)
        exact = bool(whole) and simple(whole)
        regex = "^" + pattern(whole) + "$" if exact else "^.*" + (pattern(f.steps) if simple(f.steps) else "/" + ("[^/]+" if test == "*" else test)) + "$"
        d = self.store.spark.createDataFrame([(r.path_id, r.path) for r in self.cat.rows.values()], "path_id int, path string")
        out = anchor.join(F.broadcast(d.where(F.col("path").rlike(regex)).select("path_id")), "path_id", "left_semi")
        return out if exact else self.store.among(out, ids)

    def _fragments(self, steps: tuple[Step, ...]) -> list[Fragment]:
        frs = split(steps)
        if self.options.steps == "fragments" or self.options.steps == "exact" and len(frs) == 1 and all(s.axis == "child" and s.test != "*" for s in steps):
            return frs
        return [Fragment(f.kind, (s,)) for f in frs for s in f.steps]

    def _targets(self, starts: set[int | None], f: Fragment) -> set[int]:
        if f.kind in ("down", "up"):
            return {d for _, d in fragment_pairs(self.cat, starts, f)}
        t = f.steps[0].test
        ids = self.cat.ids(lambda r: t in ("*", r.tag))
        if f.kind.endswith("sibling"):
            tops = {self.cat.parent(i) for i in starts}
            ids = {i for i in ids if self.cat.parent(i) in tops}
        return ids

    @classmethod
    def _values(cls, preds) -> bool:
        """Do predicates test text or attributes of their own context?"""
        return any(cls._values(e.args) if isinstance(e, Bool) else cls._weight(e) == 0 for e in preds)

    def _run(self, p: Path, narrow: bool = False) -> Result:
        frs, ids, df = self._fragments(p.steps), {None}, None
        mode = self.options.ordering
        recursive: list[bool] = []
        for f in frs:
            got = self._targets(ids, f)
            recursive.append(not self.cat.nest_free(got))
            ids = got
        stages = {} if mode == "late" else {s.last: s for s in ordering.stage_plan(recursive, mode)}
        ids, whole = {None}, ()
        props = ordering.Props(True, True, True)
        for k, f in enumerate(frs):
            new = self._targets(ids, f)
            if not new:
                return Result(self.store.none(), set(), self.store, ordering.Props(True, True, True))
            thin = narrow or k < len(frs) - 1
            whole = whole + f.steps if whole is not None and f.kind == "down" else None
            if df is None:
                df = self._at(new, f, whole, thin)
                props = ordering.Props(True, True, not recursive[k])
            elif f.kind == "down":
                semi = mode == "semi"
                df = self._down(df, fragment_pairs(self.cat, ids, f), new, f, semi, whole, thin)
                props = ordering.after_down(props, not recursive[k], semi)
            else:
                df = self._up(df, fragment_pairs(self.cat, ids, f), new, f, thin) if f.kind == "up" else self._ordered(df, f, ids, new, thin)
                props = ordering.Props(True, True, not recursive[k])
            for e in f.preds:
                df = self._keep(df, new, e)
            stage = stages.get(k)
            if stage is not None and stage.distinct and not props.distinct:
                df = df.dropDuplicates(["ord"])
                props = ordering.Props(False, True, props.nest_free)
            if stage is not None and stage.sort and not props.ordered:
                df = df.orderBy("ord")
                props = ordering.Props(True, props.distinct, props.nest_free)
            ids = new
        if mode == "late":  # sorted in any case, and duplicates looked for in any case
            df, props = df.dropDuplicates(["ord"]).orderBy("ord"), ordering.Props(True, True, props.nest_free)
        return Result(df, ids, self.store, props)

    def _down(self, ctx: DataFrame, pairs, ids: set[int], f: Fragment, semi: bool, whole: tuple[Step, ...] | None = None, narrow: bool = False) -> DataFrame:
        if self.options.prune and f.steps[0].axis == "descendant" and not self.cat.nest_free({a for a, _ in pairs}):
            from pathtable.operators.baselines import staircase

            ctx = staircase(ctx, self.store.bounds(ctx))
        keys = ctx.select(F.col("ord").alias("_ctx"))
        keys = keys.hint(self.options.hint) if self.options.hint else keys
        lens = lengths(self.cat, pairs)
        nodes = self._at(ids, f, whole, narrow)
        if self.options.path_filter == "join":  # the regular expression does not know which contexts fit
            nodes = self.store.among(nodes, set(lens))
        if self.options.parent_column and all(s.axis == "child" for s in f.steps) and len(f.steps) == 1:
            cand, many = nodes.withColumn("_up", F.col("parent")), False
        else:
            cand, many = containers(nodes, lens, "_up"), any(len(v) > 1 for v in lens.values())
        how = "left_semi" if semi else "inner"
        out = cand.join(keys.distinct() if semi else keys, F.col("_up") == F.col("_ctx"), how).drop("_up", "_ctx")
        return out.dropDuplicates(["ord"]) if semi and many else out

    def _up(self, ctx: DataFrame, pairs, ids: set[int], f: Fragment, narrow: bool = False) -> DataFrame:
        lens: dict[int, list[int]] = {}
        for x, a in pairs:
            lens.setdefault(x, []).append(self.cat.rows[a].key_len)
        keys = containers(ctx.where(F.col("path_id").isin(sorted(lens))).select("ord", "path_id"), {x: sorted(v) for x, v in lens.items()}, "_key")
        return self._at(ids, f if narrow else None, None, narrow).join(keys.select("_key").distinct(), F.col("ord") == F.col("_key"), "left_semi")

    def _ordered(self, ctx: DataFrame, f: Fragment, starts: set[int], ids: set[int], narrow: bool = False) -> DataFrame:
        cand = self._at(ids, f if narrow else None, None, narrow)
        if f.kind.endswith("sibling"):
            up = lambda of: by_path({i: (self.cat.rows[p].key_len if (p := self.cat.parent(i)) else 0) for i in of})
            # same parent path and same parent key; first or last context of each parent decides
            parent = by_path({i: self.cat.parent(i) or 0 for i in starts | ids})
            edge = F.min("ord") if f.kind.startswith("following") else F.max("ord")
            ends = ctx.groupBy(dewey.trunc(F.col("ord"), up(starts)).alias("_up"), parent.alias("_pp")).agg(edge.alias("_edge"))
            c = cand.withColumn("_k", dewey.trunc(F.col("ord"), up(ids))).withColumn("_kp", parent)
            cmp_ = F.col("ord") > F.col("_edge") if f.kind.startswith("following") else F.col("ord") < F.col("_edge")
            return c.join(ends, (F.col("_k") == F.col("_up")) & (F.col("_kp") == F.col("_pp")) & cmp_, "left_semi").drop("_k", "_kp")
        # a node follows some context iff it lies above the least upper bound; it precedes one iff its own bound is under the last key
        edge = F.min(dewey.upper(F.col("ord"))) if f.kind == "following" else F.max("ord")
        beyond = lambda e: F.col("ord") > e if f.kind == "following" else dewey.upper(F.col("ord")) < e
        if self.store.docs == 1:  # one bound, which goes to the scan as a literal
            bound = ctx.agg(edge).first()[0]
            if bound is None:
                return cand.where(F.lit(False))
            bound = F.lit(bytes(bound))
            return cand.where(F.col("ord") > bound) if f.kind == "following" else cand.where((F.col("ord") < bound) & beyond(bound))
        ends = ctx.groupBy(F.col("doc").alias("_doc")).agg(edge.alias("_edge"))  # a row a document
        return cand.join(ends, (F.col("doc") == F.col("_doc")) & beyond(F.col("_edge")), "left_semi")

    # --- predicates -----------------------------------------------------------------------------------------------

    @staticmethod
    def _value(s: Step):
        return F.col("text") if s.axis == "text" else F.element_at(F.col("attrs"), s.test)

    @staticmethod
    def _test(value, op: str | None, want):
        if op is None:
            return value.isNotNull()
        left = value.try_cast("double") if isinstance(want, float) else value
        return {"=": left == want, "!=": left != want, "<": left < want, "<=": left <= want, ">": left > want, ">=": left >= want}[op]

    def _keep(self, df: DataFrame, ids: set[int], e) -> DataFrame:
        """df's rows for which a predicate holds. Conjunctions are semi joins one after the other; or and not mark rows first."""
        if isinstance(e, Bool) and e.op == "and":
            for x in sorted(e.args, key=self._weight):
                df = self._keep(df, ids, x)
            return df
        if isinstance(e, Compare):
            local = self._local(ids, e)
            if local is not None:
                return df.where(local)
            return df.join(self._sat(ids, e).withColumnRenamed("ord", "_ok"), F.col("ord") == F.col("_ok"), "left_semi")
        cols, marks = df.columns, []

        def cond(x):
            nonlocal df
            if isinstance(x, Bool):
                got = [cond(y) for y in x.args]
                if x.op == "not":
                    return ~got[0]
                out = got[0]
                for y in got[1:]:
                    out = (out & y) if x.op == "and" else (out | y)
                return out
            local = self._local(ids, x)
            if local is not None:
                return F.coalesce(local, F.lit(False))
            name = f"_m{len(marks)}"
            marks.append(name)
            df = df.join(self._sat(ids, x).select(F.col("ord").alias(name)), F.col("ord") == F.col(name), "left")
            return F.col(name).isNotNull()

        c = cond(e)
        return df.where(c).select(*cols)

    @staticmethod
    def _weight(e) -> int:
        return 0 if isinstance(e, Compare) and len(e.path.steps) == 1 and e.path.steps[0].axis in ("attribute", "text", "self") else 1 if isinstance(e, Compare) else 2

    def _local(self, ids: set[int], e: Compare):
        """A condition on the context row itself, where no join is needed."""
        steps = e.path.steps
        if len(steps) == 1 and steps[0].axis in ("attribute", "text"):
            return self._test(self._value(steps[0]), e.op, e.value)
        if len(steps) == 1 and steps[0].axis in ("parent", "ancestor", "ancestor-or-self", "self") and e.op is None and not steps[0].preds:
            good = {i for i in ids if fragment_pairs(self.cat, {i}, Fragment("up", steps))}
            return F.col("path_id").isin(sorted(good) or [-1])
        return None

    def _sat(self, ids: set[int], e: Compare) -> DataFrame:
        """Keys of the contexts (of the paths given) below which a path has a node that passes the test."""
        steps = e.path.steps
        value = steps[-1] if steps[-1].axis in ("attribute", "text") else None
        frs = split(steps[:-1] if value else steps)
        f, rest = frs[0], tuple(s for g in frs[1:] for s in g.steps)
        if f.kind not in ("down", "up"):
            raise ValueError("order axes inside predicates are not supported")
        pairs = fragment_pairs(self.cat, set(ids), f)
        targets = {d for _, d in pairs}
        nodes = self.store.at(targets)
        for x in f.preds:
            nodes = self._keep(nodes, targets, x)
        if rest:
            inner = Compare(Path(rest + ((value,) if value else ()), False), e.op, e.value)
            nodes = nodes.join(self._sat(targets, inner).withColumnRenamed("ord", "_in"), F.col("ord") == F.col("_in"), "left_semi")
        elif value is not None:
            nodes = nodes.where(self._test(self._value(value), e.op, e.value))
        elif e.op is not None:
            nodes = nodes.where(self._test(F.col("text"), e.op, e.value))
        if not pairs:
            return nodes.select("ord").where(F.lit(False))
        if f.kind == "down":
            return containers(nodes, lengths(self.cat, pairs), "_up").select(F.col("_up").alias("ord")).distinct()
        # upward: contexts whose ancestor is among the nodes
        lens: dict[int, list[int]] = {}
        for x, a in pairs:
            lens.setdefault(x, []).append(self.cat.rows[a].key_len)
        ctx = containers(self.store.at(set(lens)).select("ord", "path_id"), lens, "_up")
        return ctx.join(nodes.select(F.col("ord").alias("_n")), F.col("_up") == F.col("_n"), "left_semi").select("ord").distinct()
