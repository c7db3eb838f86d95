"""Queries of the path engine for the driver, with DuckDB SQL over the base tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathtable import measure, workloads
from pathtable.operators import around, baselines, layout, rebuild, structural
from pathtable.operators.engine import Engine, Options
from pathtable.plans import sqltext
from pathtable.functions import sqlfn
from pathtable.sources import shred
from pathtable.sources.store import Store
from pathtable.sources.tables import table, tidy
from pathtable.streaming import events

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}


def engine(spark: SparkSession, sf_dir: str, corpus: str, options: Options | None = None) -> Engine:
    return Engine(shred.store(spark, sf_dir, corpus), options)


def _add(name: str, fn, sql: str | None = None) -> None:
    QUERIES[name] = fn
    if sql:
        ORACLE[name] = sql


def _n(df: DataFrame) -> DataFrame:
    return df.agg(F.count(F.lit(1)).alias("n"))


def _counts(corpus: str, queries: dict) -> None:
    for k, (path, sql) in queries.items():
        _add(f"{k}_count", lambda s, d, p=path: engine(s, d, corpus).count(p), sql)


_counts("trade", workloads.TRADE)
_counts("library", workloads.LIBRARY)
_counts("threads", workloads.THREADS)
_counts("web_auto", workloads.WEB)
_counts("log", workloads.EVENTS)
for _k in workloads.WEB:
    _add(f"{_k}_open_count", lambda s, d, p=workloads.WEB[_k][0]: engine(s, d, "web_open").count(p), workloads.WEB[_k][1])

# counts that the dictionary gives without reading a node
for _k, (_p, _sql) in {**workloads.TRADE, **workloads.LIBRARY}.items():
    if _k in ("T1", "T2", "T3", "T4", "T5", "T6", "T7", "T8", "T8b", "B2"):
        _add(f"{_k}_dictionary", lambda s, d, p=_p, c="library" if _k == "B2" else "trade": engine(s, d, c).known_count(p), _sql)


# nodes with their place in document order
def _nodes(spark, sf_dir, corpus, path, name, options=None):
    r = engine(spark, sf_dir, corpus, options).select(path)
    key = F.col("text") if name == "text" else F.element_at("attrs", name)
    return r.positions().select("pos", key.alias("key"))


for _k, (_c, _p, _name, _sql) in workloads.NODES.items():
    _add(f"{_k}_nodes", lambda s, d, c=_c, p=_p, n=_name: _nodes(s, d, c, p, n), _sql)

# evaluation variants: orderings with ordered results, and their counts
for _q in ("T14", "T18", "T19", "TA", "TB"):
    for _mode in ("late", "exit", "every_hop", "semi"):
        _add(f"{_q}_order_{_mode}", lambda s, d, q=_q, m=_mode: _nodes(s, d, *workloads.NODES[q][:3], Options(ordering=m)), workloads.NODES[_q][3])

# the system set: every query by every method
SYSTEMS = {
    "base": Options.base(), "tuned": Options.tuned(), "single": Options.single_relation(), "stepwise": Options.stepwise(), "path_table": Options.path_table(), "staircase": Options.staircase(),
}
for _corpus, _set in (("trade", {k: v for k, v in workloads.TRADE.items() if k[1:].isdigit() and int(k[1:]) < 23}), ("library", workloads.LIBRARY), ("threads", workloads.THREADS)):
    for _k, (_p, _sql) in _set.items():
        for _name, _o in SYSTEMS.items():
            _add(f"{_k}_{_name}", lambda s, d, c=_corpus, p=_p, o=_o: engine(s, d, c, o).count(p), _sql)
        _add(f"{_k}_sql", lambda s, d, c=_corpus, p=_p: _n(sqltext.run(engine(s, d, c), p, None, False)), _sql)
for _h in ("broadcast", "merge", "shuffle_hash"):
    for _q in ("T9", "T13", "TB"):
        _add(f"{_q}_sql_{_h}", lambda s, d, p=workloads.TRADE[_q][0], h=_h: _n(sqltext.run(engine(s, d, "trade"), p, h, False)), workloads.TRADE[_q][1])
        _add(f"{_q}_hint_{_h}", lambda s, d, p=workloads.TRADE[_q][0], h=_h: engine(s, d, "trade", Options(hint=h)).count(p), workloads.TRADE[_q][1])


def _dom(spark, sf_dir, corpus, top, path):
    """Every top-level element is a document of its own below a root."""
    e = engine(spark, sf_dir, corpus)
    root = top.split("/")[1]
    docs = rebuild.xml(e, top).select("target_no", F.concat(F.lit(f"<{root}>"), "xml", F.lit(f"</{root}>")).alias("xml"))
    return baselines.dom(docs, "target_no", "xml", path).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("n"))


for _corpus, _top, _set in (("library", "/library/doc", workloads.LIBRARY), ("threads", "/threads/thread", workloads.THREADS)):
    for _k, (_p, _sql) in _set.items():
        _add(f"{_k}_dom", lambda s, d, c=_corpus, t=_top, p=_p: _dom(s, d, c, t, p), _sql)
for _k, (_p, _sql) in workloads.WEB.items():
    for _policy, _tail in (("auto_close", ""), ("open_stack", "_open")):
        _add(f"{_k}{_tail}_dom", lambda s, d, p=_p, y=_policy: baselines.dom_html(table(s, d, "pages"), "page_id", "html", p, y).agg(F.sum("n").cast("long").alias("n")), _sql)


# the join menu
def _pairs(spark, sf_dir, name, algo):
    a, d, _ = workloads.JOINS[name]
    st = shred.store(spark, sf_dir, "trade")
    ai, di = st.catalog.ids(lambda r: r.tag == a), st.catalog.ids(lambda r: r.tag == d)
    if algo == "stack_merge":
        parts = max(2, int(spark.conf.get("spark.sql.shuffle.partitions")), min(structural.CASES, st.catalog.count(di) // rebuild.SEGMENT))
        with tidy(spark):
            some = st.passing(d, ids=di, every=max(1, st.catalog.count(di) // rebuild.LOOKED))
            bounds = structural.bounds_of(st.among(some, di), parts)
        return _n(structural.one_pass(st.passing(a, d, ids=ai | di), st.catalog, ai, di, bounds))
    st.el(a, d)  # both tables in one go
    return _n(structural.join(st.at(ai), st.at(di), st.catalog, ai, di, algo))


def _sizes_of(spark, sf_dir, name):
    a, d, _ = workloads.JOINS[name]
    got = measure.cardinalities(shred.store(spark, sf_dir, "trade"), a, d)
    return spark.createDataFrame([(got["anc"], got["desc"], got["pairs"])], "anc long, desc_ long, pairs long")


for _j, (_a, _d, _sql) in workloads.JOINS.items():
    for _algo in structural.ALGORITHMS:
        _add(f"{_j}_{_algo}", lambda s, d, j=_j, g=_algo: _pairs(s, d, j, g), _sql)
    _add(f"{_j}_cardinalities", lambda s, d, j=_j: _sizes_of(s, d, j), workloads.cardinality_sql(_j))


def _prepost(spark, sf_dir):
    return _n(baselines.prepost_pairs(baselines.prepost(shred.store(spark, sf_dir, "trade"), "order", "returned", keys=False), "order", "returned"))


_add("JT2_prepost", _prepost, workloads.JOINS["JT2"][2])


def _tops(spark, sf_dir):
    st = shred.store(spark, sf_dir, "threads")
    turns = engine(spark, sf_dir, "threads").select("//turn").df
    return _n(baselines.staircase(turns, st.bounds(turns)))


_add("C1_covered_contexts", _tops, "SELECT count(DISTINCT conv_id) AS n FROM conversations")

# rebuilding
_SIZES = """SELECT doc_id AS id, (8 + (n_chars > 2000)::INT + CASE WHEN l.quality IS NULL THEN 0 ELSE 2 + coalesce(l.toxic, 0) END + len(string_split(text, chr(10))))::BIGINT AS n
FROM documents LEFT JOIN labels l USING (doc_id) WHERE source = 'src3'"""


def _sizes(spark, sf_dir, method):
    r = rebuild.rebuild(engine(spark, sf_dir, "library"), "/library/doc[origin/source='src3']", method)
    return r.groupBy("target_no").agg(F.max(F.when(F.col("ord") == F.col("target"), F.element_at("attrs", "id"))).cast("long").alias("id"), F.count(F.lit(1)).alias("n")).drop("target_no")


def _rebuilt(spark, sf_dir, path, method, store=None, form=rebuild.xml):
    x = form(Engine(store, Options()) if store else engine(spark, sf_dir, "trade"), path, method)
    closing = ((F.length("xml") - F.length(F.replace("xml", F.lit("</"), F.lit("")))) / 2).cast("long")
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long")
    return x.agg(
        F.count(F.lit(1)).alias("n_targets"), zero(F.sum(closing)).alias("n_rows"), zero(F.sum(F.length("xml").cast("long"))).alias("chars"),
        zero(F.sum(F.conv(F.substring(F.md5(F.col("xml").cast("binary")), 1, 8), 16, 10).cast("long"))).alias("digest"),
    )


for _m in rebuild.METHODS:
    _add(f"rebuild_{_m}_B3", lambda s, d, m=_m: _sizes(s, d, m), _SIZES)
    for _q, _sql in workloads.REBUILT.items():
        _add(f"rebuild_{_m}_{_q}", lambda s, d, m=_m, p=workloads.TRADE[_q][0]: _rebuilt(s, d, p, m), _sql)
_add("rebuild_stack_T13", lambda s, d: _rebuilt(s, d, workloads.TRADE["T13"][0], "hybrid", None, rebuild.xml_stack), workloads.REBUILT["T13"])


def _cost(spark, sf_dir, q):
    c = measure.rebuild_cost(engine(spark, sf_dir, "trade"), workloads.TRADE[q][0])
    return c.agg(F.count(F.lit(1)).alias("targets"), F.sum("rows").alias("rows"), F.sum(F.expr("cast(hybrid_blocks <= basic_blocks + 1 as int)")).alias("hybrid_no_worse"))


for _q in ("T6", "T9", "T13"):
    _below = f"SELECT n_targets AS targets, n_rows - n_targets AS rows, n_targets AS hybrid_no_worse FROM ({workloads.REBUILT[_q]})"
    _add(f"rebuild_cost_{_q}", lambda s, d, q=_q: _cost(s, d, q), _below)

# layouts: every query read through each
for _l in layout.LAYOUTS:
    _add(f"layout_{_l}_blocks", lambda s, d, x=_l: layout.blocks(shred.store(s, d, "trade"), engine(s, d, "trade").select("/trade/regions/*/nation/customer").ids, x, False))
    for _q, (_p, _sql) in workloads.TRADE.items():
        if _q[1:].isdigit() and int(_q[1:]) < 23:
            _add(f"layout_{_l}_{_q}", lambda s, d, x=_l, p=_p: Engine(layout.LayoutStore(shred.store(s, d, "trade"), x)).count(p), _sql)
            if _q in ("T6", "T10", "T13", "T18", "T20"):
                _add(f"layout_{_l}_{_q}_rebuild", lambda s, d, x=_l, p=_p: _rebuilt(s, d, p, "hybrid", layout.LayoutStore(shred.store(s, d, "trade"), x)), workloads.REBUILT[_q])


# around the paths
def _revenue(spark, sf_dir):
    return around.group_by_ancestor(engine(spark, sf_dir, "trade"), "/trade/regions/*/nation/customer/order/lineitem/price", "nation", F.sum(F.col("text").cast("decimal(18,2)")).cast("decimal(38,2)").alias("revenue"))


_add("op_group_by_ancestor", _revenue, f"SELECT n_nationkey::BIGINT AS id, sum(l_extendedprice::DECIMAL(18,2))::DECIMAL(38,2) AS revenue FROM {workloads._LINE} GROUP BY 1")
_add("op_rollup", lambda s, d: engine(s, d, "trade").select("/trade/regions/*/nation/customer/segment").df.select(F.split("text", "x").getItem(0).alias("segment")).rollup("segment").agg(F.count(F.lit(1)).alias("n")), "SELECT c_mktsegment AS segment, count(*) AS n FROM customer GROUP BY ROLLUP (c_mktsegment)")
_add("op_top_per", lambda s, d: around.top_per(engine(s, d, "trade"), "/trade/regions/*/nation/customer/order/total", "customer", 3, F.col("num")).select("place", F.col("text").cast("decimal(18,2)").alias("total")), "SELECT place::INT AS place, o_totalprice::DECIMAL(18,2) AS total FROM (SELECT o_totalprice, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice::DECIMAL(18,2) DESC, o_orderkey) AS place FROM orders) WHERE place <= 3")
_add("op_sibling_ordinal", lambda s, d: around.sibling_ordinal(engine(s, d, "trade"), "/trade/regions/*/nation").select(F.element_at("attrs", "id").cast("long").alias("id"), "ordinal"), "SELECT n_nationkey::BIGINT AS id, row_number() OVER (PARTITION BY n_regionkey ORDER BY n_nationkey)::INT AS ordinal FROM nation")
_add("op_anti_join", lambda s, d: _n(engine(s, d, "trade").select("//order[not(lineitem)]").df), "SELECT count(*) AS n FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")


def _sets(spark, sf_dir, how):
    e = engine(spark, sf_dir, "trade")
    a, b = e.select("//customer[debt]"), e.select("//customer[order/priority='1-URGENT']")
    r = {"union": a.union, "intersect": a.intersect, "except": a.except_}[how](b)
    return r.df.select(F.element_at("attrs", "id").cast("long").alias("id"))


_A, _B = "c_acctbal < 0", "c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT')"
for _how, _cond in (("union", f"{_A} OR {_B}"), ("intersect", f"{_A} AND {_B}"), ("except", f"{_A} AND NOT {_B}")):
    _add(f"op_set_{_how}", lambda s, d, h=_how: _sets(s, d, h), f"SELECT c_custkey AS id FROM customer WHERE {_cond}")
_add("op_percentile", lambda s, d: engine(s, d, "trade").select("//order/total").df.agg(F.median("num").cast("decimal(18,2)").alias("median")), "SELECT median(o_totalprice::DECIMAL(18,2)::DOUBLE)::DECIMAL(18,2) AS median FROM orders")
_add("op_distinct", lambda s, d: _n(engine(s, d, "trade").select("//lineitem").df.select(F.element_at("attrs", "part")).distinct()), "SELECT count(DISTINCT l_partkey) AS n FROM lineitem")


def _asof(spark, sf_dir):
    e = engine(spark, sf_dir, "log")
    r = around.nearest_preceding(e.select("//event[@type='purchase']").df, e.select("//event[@type='click']").df, 16)
    return r.agg(F.count(F.lit(1)).alias("n"), F.count("prev").alias("n_prev"))


_add("op_nearest_preceding", _asof, "SELECT count(*) AS n, sum(EXISTS (SELECT 1 FROM events c WHERE c.event_type = 'click' AND c.user_id = p.user_id AND (c.ts, c.event_id) < (p.ts, p.event_id))::INT)::BIGINT AS n_prev FROM events p WHERE event_type = 'purchase'")


def _levels(spark, sf_dir, how):
    g = around.levels(engine(spark, sf_dir, "trade"), "/trade/regions/*/nation/customer/order", ("nation", "customer"), how, F.count(F.lit(1)).alias("n"))
    return g.groupBy("level").agg(F.count(F.lit(1)).alias("groups"), F.sum("n").alias("n"), F.max("n").alias("most")).withColumn("level", F.col("level").cast("long"))


for _how, _clause in (("rollup", "ROLLUP (n_nationkey, c_custkey)"), ("cube", "CUBE (n_nationkey, c_custkey)"), ("sets", "GROUPING SETS ((n_nationkey), (c_custkey))")):
    _add(f"op_{_how}_levels", lambda s, d, h=_how: _levels(s, d, h), f"SELECT level, count(*) AS groups, sum(n)::BIGINT AS n, max(n) AS most FROM (SELECT grouping(n_nationkey, c_custkey)::BIGINT AS level, count(*) AS n FROM {workloads._ORD} GROUP BY {_clause}) GROUP BY 1")
_add("op_ordered_text", lambda s, d: around.ordered_text(engine(s, d, "library"), "/library/doc/body/line", "doc").select("text"), "SELECT text FROM documents WHERE text IS NOT NULL")
_add("op_listagg", lambda s, d: engine(s, d, "trade").select("//customer/segment").df.agg(F.listagg_distinct("text", F.lit(",")).alias("x")).select(F.array_join(F.array_sort(F.split("x", ",")), ",").alias("segments")), "SELECT string_agg(DISTINCT c_mktsegment, ',' ORDER BY c_mktsegment) AS segments FROM customer")
_add("op_outer", lambda s, d: around.outer_pairs(engine(s, d, "trade"), "order", "lineitem").select(F.element_at("attrs", "id").cast("long").alias("id"), "n"), "SELECT o_orderkey AS id, count(l_orderkey) AS n FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1")
_add("op_approx_distinct", lambda s, d: engine(s, d, "trade").select("//lineitem").df.agg(F.approx_count_distinct(F.element_at("attrs", "part"), 0.02).alias("a"), F.countDistinct(F.element_at("attrs", "part")).alias("e")).select((F.abs(F.col("a") - F.col("e")) <= F.col("e") * 0.1).alias("near")), "SELECT true AS near")
_add("op_by_year", lambda s, d: engine(s, d, "trade").select("//order/date").df.groupBy(F.year(F.col("text").cast("date")).cast("long").alias("year"), F.quarter(F.col("text").cast("date")).cast("long").alias("quarter")).agg(F.count(F.lit(1)).alias("n")), "SELECT year(o_orderdate)::BIGINT AS year, quarter(o_orderdate)::BIGINT AS quarter, count(*) AS n FROM orders GROUP BY 1, 2")
_add("op_buckets", lambda s, d: engine(s, d, "trade").select("//order/total").df.groupBy(F.floor(F.log10(F.greatest("num", F.lit(1.0)))).alias("tens"), F.pmod(F.floor("num"), F.lit(7)).cast("long").alias("rest")).agg(F.count(F.lit(1)).alias("n")), "SELECT floor(log10(greatest(o_totalprice::DECIMAL(18,2)::DOUBLE, 1)))::BIGINT AS tens, floor(o_totalprice::DECIMAL(18,2)::DOUBLE)::BIGINT % 7 AS rest, count(*) AS n FROM orders GROUP BY 1, 2")
_add("op_union_of_paths", lambda s, d: _n(engine(s, d, "trade").select("//customer/credit").union(engine(s, d, "trade").select("//customer/debt")).df), "SELECT count(*) AS n FROM customer")
_add("op_first_nodes", lambda s, d: engine(s, d, "trade").select("/trade/regions/*/nation").head(7).select(F.element_at("attrs", "id").cast("long").alias("id")), "SELECT n_nationkey::BIGINT AS id FROM nation ORDER BY n_regionkey, n_nationkey LIMIT 7")
_add("op_neighbours", lambda s, d: around.neighbours(engine(s, d, "trade"), "/trade/regions/*/nation"), "SELECT n_nationkey::BIGINT AS id, lag(n_nationkey) OVER w::BIGINT AS before, lead(n_nationkey) OVER w::BIGINT AS after, ntile(2) OVER w::BIGINT AS half FROM nation WINDOW w AS (PARTITION BY n_regionkey ORDER BY n_nationkey)".replace("lag(n_nationkey) OVER w::BIGINT", "(lag(n_nationkey) OVER w)::BIGINT").replace("lead(n_nationkey) OVER w::BIGINT", "(lead(n_nationkey) OVER w)::BIGINT").replace("ntile(2) OVER w::BIGINT", "(ntile(2) OVER w)::BIGINT"))
_add("op_web_attributes", lambda s, d: engine(s, d, "web_auto").select("//div").df.select(F.explode("attrs").alias("name", "value")).groupBy("name").agg(F.count(F.lit(1)).alias("n")), "SELECT 'class' AS name, sum(len(regexp_extract_all(html, '<div class=')))::BIGINT AS n FROM pages")


def _xml_source(spark, sf_dir):
    """Nations as XML text, shredded again and counted by path."""
    e = engine(spark, sf_dir, "trade")
    docs = rebuild.xml(e, workloads.TRADE["T6"][0])
    return shred.xml_rows(docs, "target_no", "xml").groupBy("path").agg(F.count(F.lit(1)).alias("n"))


_PATHS = {
    "/nation": "nation", "/nation/name": "nation", "/nation/supplier": "supplier", "/nation/supplier/name": "supplier", "/nation/supplier/acctbal": "supplier", "/nation/customer": "customer", "/nation/customer/name": "customer", "/nation/customer/segment": "customer",
    "/nation/customer/credit": "customer WHERE c_acctbal >= 0", "/nation/customer/debt": "customer WHERE c_acctbal < 0", **{f"/nation/customer/order{t}": "orders" for t in ("", "/date", "/priority", "/total")},
    **{f"/nation/customer/order/lineitem{t}": "lineitem" for t in ("", "/quantity", "/price", "/discount", "/tax", "/linestatus", "/shipdate")}, "/nation/customer/order/lineitem/returned": "lineitem WHERE l_returnflag = 'R'", "/nation/customer/order/lineitem/accepted": "lineitem WHERE l_returnflag = 'A'",
}
_add("op_xml_source", _xml_source, "SELECT * FROM (" + " UNION ALL ".join(f"SELECT '{p}' AS path, count(*) AS n FROM {t}" for p, t in _PATHS.items()) + ") WHERE n > 0")


def _udaf(spark, sf_dir):
    sqlfn.register(spark)
    e = engine(spark, sf_dir, "trade")
    rebuild.fragments(e, rebuild.rebuild(e, workloads.TRADE["T20"][0])).createOrReplaceTempView("pieces_t20")
    return spark.sql("SELECT assemble_xml(ord, piece) AS xml FROM pieces_t20 GROUP BY target_no")


_add("op_udaf_assemble", _udaf, f"{workloads._XML} {workloads._XML_OF['T20']}")


def _udtf(spark, sf_dir):
    sqlfn.register(spark)
    rebuild.xml(engine(spark, sf_dir, "trade"), workloads.TRADE["T13"][0]).createOrReplaceTempView("xml_t13")
    return spark.sql("SELECT t.text AS name FROM xml_t13, LATERAL xpath_nodes(xml, '/customer/name') t")


_add("op_udtf_xpath", _udtf, "SELECT c_name AS name FROM customer WHERE c_mktsegment = 'BUILDING' AND c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT')")


def _reopened(spark, sf_dir):
    st = shred.store(spark, sf_dir, "trade")
    st.nodes  # all element tables
    return Engine(Store.open(spark, st.folder)).count(workloads.TRADE["T13"][0])


_add("op_store_reader", _reopened, workloads.TRADE["T13"][1])
_add("op_manifest", lambda s, d: shred.store(s, d, "library").manifest().agg(F.sum("rows").alias("rows")), "SELECT (1 + count(*) * 8 + sum((n_chars > 2000)::INT) + sum(CASE WHEN l.quality IS NULL THEN 0 ELSE 2 + coalesce(l.toxic, 0) END) + sum(len(string_split(text, chr(10)))))::BIGINT AS rows FROM documents LEFT JOIN labels l USING (doc_id)")


def _stats(spark, sf_dir):
    rows = [(n, st["elements"], st["paths"], ",".join(st["recursive"])) for n in ("trade", "threads") for st in [shred.store(spark, sf_dir, n).catalog.stats()]]
    return spark.createDataFrame(rows, "corpus string, elements long, paths long, recursive string").select("corpus", "recursive")


_add("op_collection_stats", _stats, "SELECT * FROM (VALUES ('trade', 'components,part'), ('threads', 'turn')) t(corpus, recursive)")
_add("op_catalog_paths", lambda s, d: s.createDataFrame([(n, len(shred.store(s, d, n).catalog.rows)) for n in ("library", "threads")], "corpus string, paths long"))

# streams
_add("stream_match", lambda s, d: _n(events.drain(events.match(s, d, "//event[@type='purchase']"))), workloads.EVENTS["E1"][1])
_add("stream_tumbling", lambda s, d: events.drain(events.windowed(s, d, "tumbling"), "complete"), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
_add("stream_path_counts", lambda s, d: events.drain(events.path_counts(s, d), "complete"), "SELECT unnest(['/log/user/event', '/log/user/event/ts', '/log/user/event/value', '/log/user/event/k']) AS path, (SELECT count(*) FROM events) AS n")
_add("stream_dedup", lambda s, d: events.drain(events.deduplicated(s, d)), "SELECT event_id, user_id, event_type FROM events")
for _kind, _by in (("sliding", "event_type"), ("session", "user_id")):
    _add(f"stream_{_kind}", lambda s, d, k=_kind: events.drain(events.windowed(s, d, k), "complete"))
    _add(f"stream_{_kind}_batch", lambda s, d, k=_kind: events.batch_windowed(s, d, k))
_HALF = "SELECT strftime(w, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS w FROM events) GROUP BY ALL"
_RUNS = "SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS run FROM (SELECT *, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= INTERVAL 10 MINUTE, true)::INT AS fresh FROM events)) GROUP BY user_id, run"
for _tail in ("", "_batch"):
    ORACLE[f"stream_sliding{_tail}"], ORACLE[f"stream_session{_tail}"] = _HALF, _RUNS
_add("stream_stateful", lambda s, d: events.drain(events.user_runs(s, d), "update").groupBy("user_id").agg(F.max("n").alias("n"), F.max("last_id").alias("last_id")), "SELECT user_id, count(*) AS n, max(event_id) AS last_id FROM events GROUP BY 1")
