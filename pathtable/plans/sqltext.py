"""A location path as one SQL statement over a view of the nodes: the second front, which gives the rows of the DataFrame front.

emit() writes the text, run() hands it to Spark. Hints name the join that a containment hop shall use.
"""

from __future__ import annotations

from pyspark.sql import DataFrame

from pathtable.plans.xpath import Bool, Compare, Fragment, Path, fragment_pairs, parse, split

HINTS = {None: "", "broadcast": "/*+ BROADCAST({0}) */ ", "merge": "/*+ MERGE({0}) */ ", "shuffle_hash": "/*+ SHUFFLE_HASH({0}) */ "}


class _Writer:
    def __init__(self, engine, view: str, hint: str | None):
        self.e, self.cat, self.view, self.hint, self.n = engine, engine.cat, view, HINTS[hint], 0
        self.tags: set[str] = set()  # that the statement reads

    def name(self) -> str:
        self.n += 1
        return f"t{self.n}"

    def ids(self, ids) -> str:
        return "path_id IN (" + ", ".join(map(str, sorted(ids) or [-1])) + ")"

    def at(self, ids) -> str:
        own = {self.cat.rows[i].tag for i in ids}
        self.tags |= own
        tags = ", ".join(f"'{t}'" for t in sorted(own))
        return f"SELECT * FROM {self.view} WHERE {self.ids(ids)}" + (f" AND tag IN ({tags})" if tags else "")

    def by_path(self, values: dict[int, str]) -> str:
        groups: dict[str, list[int]] = {}
        for i, v in values.items():
            groups.setdefault(v, []).append(i)
        if len(groups) == 1:
            return next(iter(groups))
        return "CASE " + " ".join(f"WHEN path_id IN ({', '.join(map(str, sorted(i)))}) THEN {v}" for v, i in groups.items()) + " END"

    def keyed(self, nodes: str, lens: dict[int, set[int]]) -> str:
        """(ord, up): the key of each container of nodes."""
        a = self.by_path({i: "array(" + ", ".join(map(str, sorted(v))) + ")" for i, v in lens.items()})
        t = self.name()
        return f"SELECT ord, substring(ord, 1, len) AS up FROM (SELECT ord, explode({a}) AS len FROM ({nodes} AND {self.ids(lens)}) {t})" if nodes.startswith("SELECT * FROM " + self.view) else f"SELECT ord, substring(ord, 1, len) AS up FROM (SELECT ord, explode({a}) AS len FROM ({nodes}) {t} WHERE {self.ids(lens)})"

    def semi(self, nodes: str, keys: str, on: str = "ord") -> str:
        a, b = self.name(), self.name()
        return f"SELECT {self.hint.format(b)}{a}.* FROM ({nodes}) {a} LEFT SEMI JOIN ({keys}) {b} ON {a}.ord = {b}.{on}"

    def fragment(self, prev: str | None, starts: set, f: Fragment) -> tuple[str, set]:
        new = self.e._targets(starts, f)
        nodes = self.at(new)
        if prev is None or not new:
            return self.where(nodes, new, f), new
        if f.kind == "down":
            lens: dict[int, set[int]] = {}
            for a, d in fragment_pairs(self.cat, starts, f):
                lens.setdefault(d, set()).add(self.cat.rows[a].key_len)
            k, c = self.name(), self.name()
            hit = f"SELECT {self.hint.format(c)}{k}.ord FROM ({self.keyed(nodes, lens)}) {k} LEFT SEMI JOIN ({prev}) {c} ON {k}.up = {c}.ord"
            out = self.semi(nodes, hit)
        elif f.kind == "up":
            lens = {}
            for x, a in fragment_pairs(self.cat, starts, f):
                lens.setdefault(x, set()).add(self.cat.rows[a].key_len)
            out = self.semi(nodes, self.keyed(prev, lens), "up")
        elif f.kind.endswith("sibling"):
            up = self.by_path({i: str(self.cat.rows[p].key_len if (p := self.cat.parent(i)) else 0) for i in starts | new})
            parent = self.by_path({i: str(self.cat.parent(i) or 0) for i in starts | new})
            edge, cmp_ = ("min", ">") if f.kind.startswith("following") else ("max", "<")
            a, b, c = self.name(), self.name(), self.name()
            ends = f"SELECT substring(ord, 1, {up}) AS up, {parent} AS pp, {edge}(ord) AS edge FROM ({prev}) {c} GROUP BY 1, 2"
            keyed = f"SELECT *, substring(ord, 1, {up}) AS up_, {parent} AS pp_ FROM ({nodes})"
            out = f"SELECT {a}.* FROM ({keyed}) {a} LEFT SEMI JOIN ({ends}) {b} ON {a}.up_ = {b}.up AND {a}.pp_ = {b}.pp AND {a}.ord {cmp_} {b}.edge"
        else:
            a, b, c = self.name(), self.name(), self.name()
            edge, cmp_ = ("min(concat(ord, X'FF'))", "{0}.ord > {1}.edge") if f.kind == "following" else ("max(ord)", "concat({0}.ord, X'FF') < {1}.edge")
            ends = f"SELECT doc, {edge} AS edge FROM ({prev}) {c} GROUP BY doc"
            out = f"SELECT {self.hint.format(b) or HINTS['broadcast'].format(b) if self.e.store.docs == 1 else ''}{a}.* FROM ({nodes}) {a} LEFT SEMI JOIN ({ends}) {b} ON {a}.doc = {b}.doc AND {cmp_.format(a, b)}"
        return self.where(out, new, f), new

    def where(self, nodes: str, ids: set, f: Fragment) -> str:
        for e in f.preds:
            t = self.name()
            nodes = f"SELECT * FROM ({nodes}) {t} WHERE {self.cond(t, ids, e)}"
        return nodes

    def value(self, s) -> str:
        return "text" if s.axis == "text" else f"attrs['{s.test}']"

    @staticmethod
    def test(value: str, op: str | None, want) -> str:
        if op is None:
            return f"{value} IS NOT NULL"
        if isinstance(want, float):
            return f"coalesce(try_cast({value} AS DOUBLE) {op} {want!r}D, false)"
        return f"coalesce({value} {op} '" + want.replace("\\", "\\\\").replace("'", "\\'") + "', false)"

    def cond(self, t: str, ids: set, e) -> str:
        if isinstance(e, Bool):
            parts = [self.cond(t, ids, x) for x in e.args]
            return f"(NOT {parts[0]})" if e.op == "not" else "(" + f" {e.op.upper()} ".join(parts) + ")"
        steps = e.path.steps
        if len(steps) == 1 and steps[0].axis in ("attribute", "text"):
            return f"({self.test(f'{t}.' + self.value(steps[0]), e.op, e.value)})"
        s = self.name()
        return f"EXISTS (SELECT 1 FROM ({self.sat(ids, e)}) {s} WHERE {s}.ord = {t}.ord)"

    def sat(self, ids: set, e: Compare) -> str:
        """Keys of the contexts below or above which the path of a predicate has a node that passes."""
        steps = e.path.steps
        value = steps[-1] if steps[-1].axis in ("attribute", "text") else None
        frs = split(steps[:-1] if value else steps)
        f, rest = frs[0], tuple(s for g in frs[1:] for s in g.steps)
        if f.kind not in ("down", "up"):
            raise ValueError("order axes inside predicates are not supported")
        pairs = fragment_pairs(self.cat, set(ids), f)
        targets = {d for _, d in pairs}
        nodes = self.where(self.at(targets), targets, f)
        t = self.name()
        if rest:
            nodes = self.semi(nodes, self.sat(targets, Compare(Path(rest + ((value,) if value else ()), False), e.op, e.value)))
        elif value is not None or e.op is not None:
            nodes = f"SELECT * FROM ({nodes}) {t} WHERE {self.test(self.value(value) if value else 'text', e.op, e.value)}"
        lens: dict[int, set[int]] = {}
        if f.kind == "down":
            for a, d in pairs:
                lens.setdefault(d, set()).add(self.cat.rows[a].key_len)
            return f"SELECT DISTINCT up AS ord FROM ({self.keyed(nodes, lens)})" if lens else f"SELECT ord FROM {self.view} WHERE false"
        for x, a in pairs:
            lens.setdefault(x, set()).add(self.cat.rows[a].key_len)
        if not lens:
            return f"SELECT ord FROM {self.view} WHERE false"
        k, n = self.name(), self.name()
        return f"SELECT DISTINCT {k}.ord FROM ({self.keyed(self.at(set(lens)), lens)}) {k} LEFT SEMI JOIN ({nodes}) {n} ON {k}.up = {n}.ord"


def emit(engine, path: str, view: str | None = None, hint: str | None = None, ordered: bool = True) -> str:
    """The SQL of a path over a view with the store's columns; rows of nodes, in document order if asked."""
    return _statement(engine, path, view, hint, ordered)[0]


def _statement(engine, path: str, view: str | None, hint: str | None, ordered: bool) -> tuple[str, set[str]]:
    """The SQL, and the tags that it reads."""
    p = parse(path)
    value = p.steps[-1] if p.steps[-1].axis in ("attribute", "text") else None
    w, sql, ids = _Writer(engine, view or f"nodes_{engine.store.name}", hint), None, {None}
    for f in split(p.steps[:-1] if value else p.steps):
        sql, ids = w.fragment(sql, ids, f)
    columns = "ord, path_id, depth, doc, tag, attrs, " + (f"{w.value(value)} AS text" if value else "text")
    last = f" WHERE {w.value(value)} IS NOT NULL" if value else ""
    return f"SELECT {columns} FROM ({sql}) {w.name()}{last}" + (" ORDER BY ord" if ordered else ""), w.tags


def run(engine, path: str, hint: str | None = None, ordered: bool = True) -> DataFrame:
    view = f"nodes_{engine.store.name}"
    sql, tags = _statement(engine, path, view, hint, ordered)
    (engine.store.el(*sorted(tags)) if tags else engine.store.none()).createOrReplaceTempView(view)
    return engine.store.spark.sql(sql)
