import re
import xml.etree.ElementTree as ET
from pathlib import Path

import pytest
from hypothesis import given
from hypothesis import strategies as st
from pyspark.sql import functions as F

from pathtable import measure, queries, workloads
from pathtable.functions import dewey, sqlfn
from pathtable.operators import baselines, layout, rebuild, structural
from pathtable.operators.engine import Engine, Options, numbered
from pathtable.plans import ordering, sqltext
from pathtable.plans.xpath import Fragment, fragment_pairs, parse, pattern, split
from pathtable.sources import shred
from pathtable.sources.catalog import Catalog, PathRow
from pathtable.sources.store import Store

VECTORS = st.lists(st.tuples(st.integers(0, 254), st.integers(0, 2**55)), min_size=1, max_size=5)


@given(VECTORS, VECTORS)
def test_keys_sort_like_vectors_and_bound_their_subtrees(a, b):
    x, y = dewey.encode(a), dewey.encode(b)
    assert (x < y) == (a < b)
    assert (y.startswith(x) and x != y) == (len(b) > len(a) and b[: len(a)] == a)
    if y.startswith(x):
        assert x <= y < x + dewey.TOP
    elif y > x:
        assert y > x + dewey.TOP


def toy() -> Catalog:
    paths = ["/r", "/r/a", "/r/a/a", "/r/a/b", "/r/a/a/b", "/r/a/b/c", "/r/t", "/r/t/b", "/r/t/s"]
    return Catalog([PathRow(i, p, p.rpartition("/")[2], p.count("/"), 8 * p.count("/"), 1) for i, p in enumerate(sorted(paths, key=lambda p: p.split("/")), 1)])


def test_recursion_of_the_toy_tree():
    cat = toy()
    assert cat.recursive_tags("data") == {"a"} == cat.recursive_tags("graph")
    assert not cat.nest_free(cat.ids(lambda r: r.tag == "a")) and cat.nest_free(cat.ids(lambda r: r.tag == "c"))


def test_pairs_agree_with_patterns():
    cat = toy()
    for text in ("/r/a", "//b", "/r/*/b", "//a//b", "/r//b/c"):
        f = split(parse(text).steps)[0]
        got = {d for _, d in fragment_pairs(cat, {None}, f)}
        assert got == {i for i, r in cat.rows.items() if re.fullmatch(pattern(f.steps), r.path)}, text


def test_parser_splits_and_refuses():
    frs = split(parse("/a/b[c='1' and not(d)]//e/ancestor::f/following::g").steps)
    assert [f.kind for f in frs] == ["down", "down", "up", "following"]
    assert len(frs[0].preds) == 1 and isinstance(frs[1], Fragment)
    for bad in ("/a[", "/a/b]", "namespace::x", "/a[/b]", "//@id"):
        with pytest.raises(ValueError):
            parse(bad)


def test_stage_plan_cases():
    cut = ordering.stage_plan([True, False, False], "exit")
    assert [(s.first, s.last, s.distinct) for s in cut] == [(0, 1, True), (2, 2, False)]
    assert not any(s.distinct for s in ordering.stage_plan([False, False, False], "exit"))
    assert ordering.stage_plan([True, True], "exit")[-1].distinct
    assert ordering.stage_plan([True, False], "late")[0].sort


@pytest.mark.parametrize("name", ["T3", "T6", "T8", "T9", "T10", "T12", "T15", "T17", "T19", "T20", "T21", "T22", "T24", "TB", "TG2"])
def test_trade(spark, sf, duck, same, name):
    path, sql = workloads.TRADE[name]
    same(queries.engine(spark, sf, "trade").count(path), duck, sql)


@pytest.mark.parametrize("name", ["B1", "B4", "B7", "B9"])
def test_library(spark, sf, duck, same, name):
    same(queries.engine(spark, sf, "library").count(workloads.LIBRARY[name][0]), duck, workloads.LIBRARY[name][1])


@pytest.mark.parametrize("name", list(workloads.THREADS))
def test_threads(spark, sf, duck, same, name):
    same(queries.engine(spark, sf, "threads").count(workloads.THREADS[name][0]), duck, workloads.THREADS[name][1])


def test_variants_agree(spark, sf):
    store = shred.store(spark, sf, "trade")
    for q in ("TB", "T16"):
        got = {Engine(store, Options(path_filter=f, ordering=o)).select(workloads.TRADE[q][0]).df.select(F.hex("ord")).distinct().count() for f in ("idlist", "join") for o in ordering.MODES}
        assert len(got) == 1


def test_inner_join_repeats_where_contexts_nest(spark, sf):
    t = queries.engine(spark, sf, "threads")
    ids = t.cat.ids(lambda r: r.tag == "turn")
    pairs = structural.join(t.store.at(ids), t.store.at(ids), t.cat, ids, ids)
    assert pairs.count() > pairs.select("desc_ord").distinct().count() == t.select("//turn//turn").df.count()
    flat = t.select("/threads/thread/turn/text")
    assert measure.sorted_unique(flat.df)["distinct"]


@pytest.mark.parametrize("algo", structural.ALGORITHMS)
def test_join_menu(spark, sf, duck, algo):
    st_ = shred.store(spark, sf, "trade")
    for j in ("JT4", "JT6"):
        a, d, sql = workloads.JOINS[j]
        ai, di = st_.catalog.ids(lambda r, a=a: r.tag == a), st_.catalog.ids(lambda r, d=d: r.tag == d)
        assert structural.join(st_.at(ai), st_.at(di), st_.catalog, ai, di, algo).count() == duck.sql(sql).fetchall()[0][0]


def test_semi_and_anti_cover_the_lower_side(spark, sf):
    st_ = shred.store(spark, sf, "trade")
    ai, di = st_.catalog.ids(lambda r: r.tag == "customer"), st_.catalog.ids(lambda r: r.tag == "name")
    n = [structural.join(st_.at(ai), st_.at(di), st_.catalog, ai, di, how=h).count() for h in ("left_semi", "left_anti")]
    assert sum(n) == st_.at(di).count() and n[0] == st_.at(ai).count()


@pytest.mark.parametrize("corpus,path", [("library", "/library/doc[origin/source='src3']"), ("threads", "//turn[@role='user']"), ("trade", "/trade/catalog/part/components/part[@id='1']")])
def test_rebuilds_agree_and_parse(spark, sf, corpus, path):
    e = queries.engine(spark, sf, corpus)
    texts = {m: sorted(r.xml for r in rebuild.xml(e, path, m).collect()) for m in rebuild.METHODS}
    assert len({tuple(x) for x in texts.values()}) == 1
    sizes = sorted(sum(1 for _ in ET.fromstring(x).iter()) for x in texts["hybrid"])
    rows = rebuild.rebuild(e, path).groupBy("target_no").count()
    assert sizes == sorted(r["count"] for r in rows.collect())


def test_special_characters_survive(spark, sf):
    e = queries.engine(spark, sf, "library")
    some = e.select("/library/doc")
    some.df = some.df.join(e.select("/library/doc/body/line").df.where(F.col("text").rlike("[<>&]")).select(F.substring("ord", 1, 16).alias("ord")).distinct(), "ord", "left_semi")
    for r in rebuild.xml(e, some).collect():
        ET.fromstring(r.xml)


def test_dense_numbers(spark, sf):
    e = queries.engine(spark, sf, "trade")
    got = [r.target_no for r in rebuild.number(e.select("/trade/regions/*/nation").df, "dense").orderBy("target").collect()]
    assert got == list(range(25))


def test_cost_of_five_small_tables():
    assert 5 * measure.height(measure.PER_BLOCK + 1) == 10
    assert measure.height(1) == 1


def test_hybrid_touches_no_more_than_basic(spark, sf):
    c = measure.rebuild_cost(queries.engine(spark, sf, "trade"), "/trade/regions/*/nation")
    assert c.where("hybrid_blocks > basic_blocks + 1").count() == 0 and c.count() == 25


def test_layouts(spark, sf, duck, same):
    st_ = shred.store(spark, sf, "trade")
    assert sum(n for _, _, n, _ in st_.segments()) == st_.nodes.count()
    first = st_.segments()[0]
    assert layout.files_touched(st_, first[0], first[0]) == 1
    for name in layout.LAYOUTS:
        e = Engine(layout.LayoutStore(st_, name))
        for q in ("T6", "T13", "T16"):
            same(e.count(workloads.TRADE[q][0]), duck, workloads.TRADE[q][1])
        assert sorted(r.xml for r in rebuild.xml(e, workloads.TRADE["T20"][0]).collect()) == sorted(r[0] for r in duck.sql(f"{workloads._XML} {workloads._XML_OF['T20']}").fetchall())


def test_scans_push_paths_and_read_few_columns(spark, sf):
    e = queries.engine(spark, sf, "trade")
    plan = measure.plan_text(e.select(workloads.TRADE["T13"][0]).df)
    assert "In(path_id" in plan and re.search(r"PartitionFilters: \[[^\]]*tag", plan) and "ExistingRDD" not in plan
    count = measure.plan_text(e.count("/trade/regions/*/nation"))
    assert "attrs" not in count and "text" not in count
    near = measure.plan_text(e.store.between([(b"\1", b"\2")], e.cat.ids()))
    assert "GreaterThan(ord" in near and "LessThan(ord" in near
    following = measure.plan_text(e.select(workloads.TRADE["T20"][0]).df)
    assert "SortMergeJoin" not in following and "GreaterThan(ord" in following


@pytest.mark.parametrize("name", ["T5", "T9", "T14", "T18", "T20", "TA", "TB", "TG2", "B7", "C2", "C3"])
def test_nodes_in_document_order(spark, sf, duck, same, name):
    same(queries.QUERIES[f"{name}_nodes"](spark, sf), duck, queries.ORACLE[f"{name}_nodes"])


def test_first_nodes_without_a_sort_of_all(spark, sf):
    e = queries.engine(spark, sf, "trade")
    r = e.select("//customer")
    assert [bytes(x.ord) for x in r.iter_ordered(5)] == [bytes(x.ord) for x in r.head(5).collect()]


def test_order_properties(spark, sf):
    t = queries.engine(spark, sf, "threads", Options(ordering="exit"))
    inner = t.select("//turn[@role]//turn[@role]/text")
    assert inner.props.distinct and "Aggregate(" in measure.plan_text(inner.df)
    flat = queries.engine(spark, sf, "trade", Options(ordering="exit")).select(workloads.TRADE["TA"][0])
    assert flat.props.distinct and flat.props.ordered and measure.sorted_unique(flat.df)["distinct"]
    late = queries.engine(spark, sf, "trade", Options(ordering="late")).select(workloads.TRADE["TA"][0])
    assert measure.shape(late.df)["sorts"] > 0


@pytest.mark.parametrize("name", ["T7", "T9", "T10", "T15", "T17", "T20", "T21", "T22", "TB"])
def test_sql_front_gives_the_same_rows(spark, sf, name):
    e = queries.engine(spark, sf, "trade")
    path = workloads.TRADE[name][0]
    rows = lambda df: [bytes(r.ord) for r in df.select("ord").collect()]
    want = rows(e.select(path).ordered())
    assert rows(sqltext.run(e, path)) == want == rows(sqltext.run(e, path, "merge"))
    assert ("MERGE" in sqltext.emit(e, path, hint="merge")) == (name in ("T10", "T15", "T17", "T20", "TB"))


@pytest.mark.parametrize("name", ["T1", "T2", "T9", "T13", "T18"])
def test_rebuilds_equal_sql(spark, sf, duck, same, name):
    for m in ("basic", "hybrid"):
        same(queries.QUERIES[f"rebuild_{m}_{name}"](spark, sf), duck, workloads.REBUILT[name])


def test_rebuild_methods_differ_in_plan(spark, sf):
    e = queries.engine(spark, sf, "trade")
    files = {m: set(rebuild.rebuild(e, "/trade/regions/*/nation", m).inputFiles()) for m in rebuild.METHODS}
    assert all("/el/" in f for f in files["direct"] | files["basic"])
    assert any("/el/" in f for f in files["hybrid"]) and any("/global/" in f for f in files["hybrid"])
    assert all("/global/" in f for f in files["single"])


def test_serializer_across_cuts(spark, sf):
    e = queries.engine(spark, sf, "library")
    want = rebuild.xml_stack(e, "/library").collect()[0].xml
    cuts = [bytes(r.ord) for r in e.store.nodes.select("ord").orderBy("ord").collect()][7::41]
    e.store._manifest, kept = [(b"", b"", 0, ""), *((c, c, 0, "") for c in cuts)], e.store.segments()
    rows = e.store.relation().withColumn("target_no", F.lit(0))
    got = rebuild.to_xml(e, rows).collect()[0].xml
    e.store._manifest = kept
    assert got == want


@pytest.mark.parametrize("name", list(workloads.WEB))
def test_web_equals_a_walk(spark, sf, name):
    for corpus, tail in (("web_auto", ""), ("web_open", "_open")):
        assert queries.engine(spark, sf, corpus).count(workloads.WEB[name][0]).first()[0] == queries.QUERIES[f"{name}{tail}_dom"](spark, sf).first()[0]


def test_walk_agrees_on_the_toy_tree():
    top = baselines.tree_of_xml("<r><a i='1'><a><b/></a><b><c>5</c></b></a><t><b/><s>x</s></t></r>")
    n = lambda p: len(baselines.walk(top, p))
    assert [n(p) for p in ("//a[b]/b", "//a//b", "//c/ancestor::a", "//s/preceding::b", "//a/following::b", "//b[c>=5]", "//a/@i", "//b/preceding-sibling::*", "//a[not(a)]")] == [2, 2, 1, 3, 2, 1, 1, 1, 1]


def test_join_algorithms_have_plans_of_their_own(spark, sf):
    st_ = shred.store(spark, sf, "trade")
    ai, di = st_.catalog.ids(lambda r: r.tag == "order"), st_.catalog.ids(lambda r: r.tag == "returned")
    plan = lambda a: measure.plan_text(structural.join(st_.at(ai), st_.at(di), st_.catalog, ai, di, a))
    assert "CoGroup" in plan("index_nl") and "NestedLoop" in plan("theta") and "SortMergeJoin" in plan("sort_merge")
    assert "MapInPandas" in plan("stack_merge") and "MapInPandas" in plan("broadcast_search") and "InPandas" not in plan("prefix_hash")


def test_segments(spark):
    bounds = [bytes([1, k]) for k in range(0, 250, 10)]
    keys = [bytes([1, k, 7]) for k in range(0, 255, 3)] + [b"\0", b"\2"]
    import bisect

    d = spark.createDataFrame([(bytearray(k),) for k in keys], "ord binary")
    for b in (bounds, bounds * 1, [bytes([1, k // 256, k % 256]) for k in range(300)], []):
        got = d.select("ord", structural.segment(F.col("ord"), b).alias("s")).collect()
        assert all(r.s == bisect.bisect_right(b, bytes(r.ord)) for r in got)


def test_store_reopens(spark, sf):
    st_ = shred.store(spark, sf, "threads")
    again = Store.open(spark, st_.folder)
    assert again.catalog.rows == st_.catalog.rows and again.nodes.count() == st_.nodes.count() and again.docs == st_.docs


def test_system_methods_agree(spark, sf, duck, same):
    for q in ("T8", "T13", "T15", "T17", "T22"):
        for name, o in queries.SYSTEMS.items():
            same(queries.engine(spark, sf, "trade", o).count(workloads.TRADE[q][0]), duck, workloads.TRADE[q][1])


def test_baselines(spark, sf, duck):
    st_ = shred.store(spark, sf, "trade")
    assert baselines.stepwise(st_, "//part//name").count() == duck.sql("select count(*) from part").fetchall()[0][0]
    assert baselines.path_table(st_, "/trade/regions/*/nation[@id='7']").count() == 1
    xml = rebuild.xml(queries.engine(spark, sf, "threads"), "/threads/thread").withColumn("id", F.col("target_no"))
    n = baselines.dom(xml, "id", "xml", "//turn").agg(F.sum("n")).first()[0]
    assert n == queries.engine(spark, sf, "threads").count("//turn").first()[0]


def test_lenient_html():
    html = "<html><body><p>a<b>x<p>c<script>if('</p>')</script><br>d</body>"
    auto = [p for _, p, _, _ in shred.parse_html(html, "auto_close")]
    open_ = [p for _, p, _, _ in shred.parse_html(html, "open_stack")]
    assert "/html/body/p" in auto and auto.count("/html/body/p") == 2 and not any("p/b/p" in p for p in auto)
    assert any("p/b/p" in p for p in open_) and len(auto) == len(open_)
    assert shred.parse_html("", "auto_close") == []


def test_plans(spark, sf):
    e = queries.engine(spark, sf, "trade")
    s = measure.shape(e.select(workloads.TRADE["T13"][0]).df)
    assert s["nested_loops"] == 0 and s["joins"] >= 1
    x = e.explain(workloads.TRADE["TB"][0])
    assert x["n_joins"] == 2 and x["fragments"][0]["recursive"]


def test_streams(spark, sf, duck, same):
    for q in ("stream_match", "stream_tumbling", "stream_dedup", "stream_sliding", "stream_session", "stream_stateful"):
        same(queries.QUERIES[q](spark, sf), duck, queries.ORACLE[q])


def test_sql_functions(spark):
    sqlfn.register(spark)
    assert spark.sql("select dewey_depth(X'00000000000000010000000000000002')").first()[0] == 2
    assert spark.sql("select count(*) from ord_prefixes(X'000000000000000100000000000000020000000000000003')").first()[0] == 2


@pytest.mark.parametrize("name", ["op_group_by_ancestor", "op_rollup", "op_top_per", "op_sibling_ordinal", "op_anti_join", "op_set_except", "op_nearest_preceding", "rebuild_basic_B3", "op_cube_levels", "op_sets_levels", "op_ordered_text", "op_xml_source", "op_udaf_assemble", "op_udtf_xpath", "op_neighbours", "rebuild_cost_T6", "JT2_prepost"])
def test_operators(spark, sf, duck, same, name):
    same(queries.QUERIES[name](spark, sf), duck, queries.ORACLE[name])


def test_scoreboard():
    got = measure.scoreboard({"a": {"x": 1.0, "y": 3.0}, "b": {"x": 2.0, "y": 1.0}, "c": {"x": 1.0, "y": None}}, "x", "y")
    assert (got["wins"], got["losses"], got["ran_both"]) == (1, 1, 2) and got["median_win"] == 200


def test_many_paths_keep_tags_and_depths(spark):
    from pathtable.functions import dewey
    from pathtable.sources import shred

    top = spark.range(1).selectExpr("'/r' as path").withColumn("ord", dewey.component(1))
    below = spark.range(1, 1451).selectExpr("id", "concat('/r/t', id) as path").withColumn("ord", dewey.child(dewey.component(1), 1, F.col("id")))
    rows = top.select("ord", "path").union(below.select("ord", "path")).withColumn("text", F.lit("x")).withColumn("attrs", F.lit(None).cast("map<string,string>"))
    store = shred._finish(spark, "many", rows)
    got = [(r.tag, r.depth) for r in store.nodes.orderBy("ord").collect()]
    assert got == [("r", 1), *((f"t{i}", 2) for i in range(1, 1451))]


def test_numbers_hang_on_the_data_alone(spark):
    """Partitions that adaptive planning merges by their bytes differ between the narrow counts and the wide rows."""
    ord_ = dewey.component(1, F.col("id"))
    wide = spark.range(20_000).select(ord_.alias("ord"), "id", F.repeat(F.sha2(F.col("id").cast("string"), 256), 8).alias("text"), (F.col("id") % 3).alias("tag"))
    kept = {k: spark.conf.get(k, None) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.advisoryPartitionSizeInBytes", "spark.sql.adaptive.coalescePartitions.minPartitionSize", "spark.sql.adaptive.coalescePartitions.parallelismFirst")}
    try:
        for k, v in zip(kept, ("40", "64k", "1k", "false"), strict=True):
            spark.conf.set(k, v)
        shuffled = wide.repartition(7, "id")
        assert numbered(shuffled, "pos").where("pos <> id").count() == 0
        assert numbered(shuffled, "pos").agg(F.sum(F.octet_length("text") * (F.col("pos") - F.col("id")))).first()[0] == 0
        by = layout.block_map(shuffled, 1, "tag")
        assert by.agg(F.sum(F.octet_length("text")), F.sum(F.abs(F.col("block") * 3 + F.col("tag") - F.col("id")))).first()[1] == 0
    finally:
        for k, v in kept.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def test_a_query_leaves_what_it_reads(spark, sf):
    """The store wrote every node three times before a path was looked up."""
    import os

    st_ = shred.trade(spark, sf)
    assert Engine(st_).count("/trade/regions/*/nation/customer").first()[0] == st_.catalog.count(st_.catalog.ids(lambda r: r.tag == "customer"))
    folder = st_.folder.removeprefix("file:")
    assert [x for x in os.listdir(f"{folder}/el") if x.startswith("tag=")] == ["tag=customer"] and not os.path.exists(f"{folder}/global")
    assert layout.LayoutStore(st_, "heap_key_path").narrow(st_.catalog.ids(lambda r: r.tag == "debt")).count() > 0
    assert [x for x in os.listdir(f"{folder}/el") if x.startswith("tag=")] == ["tag=customer"]


def test_only_lines_that_agree_are_ranked(spark, sf, tmp_path, monkeypatch):
    """Lines with distinct keys aren't ranked, so that only what is asked for is dealt out; lines that agree in all keys stay apart."""
    plan = lambda s, tag: s.families["line"].make({tag}, False)._jdf.queryExecution().executedPlan().toString()
    lines = spark.read.parquet(f"{sf}/lineitem.parquet").limit(300)
    lines = lines.dropDuplicates(["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"])
    some = lines.orderBy("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey").limit(40)
    again = some.withColumn("l_returnflag", F.lit("R")).withColumn("l_quantity", F.col("l_quantity") + 1)
    keys = {}
    for name, rows in (("apart", lines), ("agree", lines.union(again).union(some))):
        at = tmp_path / name
        at.mkdir()
        for f in Path(sf).glob("*.parquet"):
            if f.stem != "lineitem":
                (at / f.name).symlink_to(f)
        rows.write.parquet(f"{at}/lineitem.parquet")
        for most in (shred.RANKED, 0):
            monkeypatch.setattr(shred, "RANKED", most)
            s = shred.trade(spark, str(at))
            got = {t: [bytes(r.ord) for r in s.passing(t).select("ord").collect()] for t in ("lineitem", "quantity", "returned")}
            assert len(set(got["lineitem"])) == len(got["lineitem"]) == rows.count()
            assert {k[:-8] for k in got["quantity"]} == set(got["lineitem"]) and len(got["quantity"]) == rows.count()
            assert len(set(got["returned"])) == rows.where("l_returnflag = 'R'").count() and {k[:-8] for k in got["returned"]} <= set(got["lineitem"])
            assert ("Window" in plan(s, "returned")) == (name == "agree") and (name == "agree" or "l_tax" not in plan(s, "returned"))
            assert keys.setdefault(name, sorted(got["returned"])) == sorted(got["returned"])


def test_ranked_blocks_equal_blocks_of_all(spark, sf):
    st_ = shred.store(spark, sf, "trade")
    ids = st_.catalog.ids(lambda r: r.tag == "customer")
    want = layout.block_map(st_.nodes.select("ord", "path_id"), 100).where(F.col("path_id").isin(sorted(ids))).groupBy("block").count()
    got = layout.ranked(st_, ids, 100).groupBy("block").count()
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_sort_merge_tests_pairs_of_small_segments(spark, sf, monkeypatch):
    st_ = shred.store(spark, sf, "trade")
    ai, di = st_.catalog.ids(lambda r: r.tag == "customer"), st_.catalog.ids(lambda r: r.tag == "lineitem")
    asked, real = [], structural.bounds_of
    monkeypatch.setattr(structural, "bounds_of", lambda nodes, parts: asked.append(parts) or real(nodes, parts))
    assert structural.join(st_.at(ai), st_.at(di), st_.catalog, ai, di, "sort_merge").count() == st_.catalog.count(di)
    assert asked and asked[0] >= st_.catalog.count(di) // 500 > 4


def _held(st_, *parts) -> set[str]:
    """The element tables, or the paths of a layout's heap, that a store has written."""
    at = Path(st_.folder.removeprefix("file:"), *parts)
    return {p.name.removeprefix("tag=") for p in at.glob("tag=*")}


def test_nested_targets_deal_each_node_out_once(spark, sf, duck, same, monkeypatch):
    st_ = shred.trade(spark, sf)
    monkeypatch.setattr(rebuild, "SEGMENT", 50)  # many targets meet several segments
    e = Engine(layout.LayoutStore(st_, "heap_key"))
    x = rebuild.xml(e, workloads.TRADE["T18"][0])
    assert "Generate explode" not in x._jdf.queryExecution().analyzed().toString().split("MapInArrow")[0]
    got = x.select("xml")
    want = duck.sql(f"{workloads._XML} {workloads._XML_OF['T18']}").fetchall()
    assert sorted(r.xml for r in got.collect()) == sorted(r[0] for r in want)
    lines = st_.families["line"].ids
    assert not spark.read.parquet(f"{e.store.at_folder}/rows").where(F.col("path_id").isin(*lines)).count()


@pytest.mark.parametrize("method,name", [("direct", "T4"), ("direct", "T13"), ("basic", "T22")])
def test_rebuilding_keeps_no_table_of_what_is_below(spark, sf, duck, same, method, name):
    st_ = shred.trade(spark, sf)
    x = rebuild.xml(Engine(st_), workloads.TRADE[name][0], method)
    want = duck.sql(f"{workloads._XML} {workloads._XML_OF[name]}").fetchall()
    assert sorted(r.xml for r in x.collect()) == sorted(r[0] for r in want)
    assert not _held(st_, "el") & {"lineitem", "quantity", "shipdate", "size", "type"}


def test_stack_merge_keeps_no_table_of_either_side(spark, sf, duck, monkeypatch):
    st_ = shred.trade(spark, sf)
    monkeypatch.setattr(shred, "store", lambda *a: st_)
    monkeypatch.setattr(structural, "PACKED", 700)
    for j in ("JT3", "JT6"):
        assert queries._pairs(spark, sf, j, "stack_merge").first()[0] == duck.sql(workloads.JOINS[j][2]).fetchall()[0][0]
    assert not _held(st_, "el")


def test_counted_rows_stand_for_several_nodes(spark, sf):
    st_ = shred.store(spark, sf, "trade")
    got = st_.counted(40).agg(F.count(F.lit(1)).alias("rows"), F.sum("weight").alias("n")).first()
    assert got.n == st_.catalog.stats()["elements"] > got.rows


def test_interval_labels_of_some_tags_make_no_other_nodes(spark, sf, monkeypatch):
    """Labels came from a table of all nodes, each dealt out for every container."""
    monkeypatch.setattr(shred, "LINES", 2)  # an order's lines take several stretches
    st_ = shred.trade(spark, sf)
    got = {tags: baselines.prepost(st_, *tags, keys=keys).collect() for tags, keys in ((("order", "returned"), False), ((), True))}
    assert not _held(st_, "el")
    assert st_.stretches(["order", "returned"], False).count() < st_.catalog.stats()["elements"] / 6
    rows = sorted((bytes(r.ord), r.tag, r.depth) for r in st_.nodes.select("ord", "tag", "depth").collect())
    want, open_ = {}, []
    for pre, (k, tag, depth) in enumerate([*rows, (b"\xff", "", 0)]):
        while open_ and not k.startswith(open_[-1][1]):
            at, key, t, d = open_.pop()
            want[key] = (t, d, at, pre - d)  # pre - at - 1 nodes are below
        open_.append((pre, k, tag, depth))
    for tags, labels in got.items():
        some = {k: v for k, v in want.items() if not tags or v[0] in tags}
        if "ord" in labels[0]:
            assert {bytes(r.ord): (r.tag, r.depth, r.pre, r.post) for r in labels} == some and len(labels) == len(some)
        else:
            assert sorted((r.tag, r.depth, r.pre, r.post) for r in labels) == sorted(some.values())
    pairs = {(bytes(r.anc_ord), bytes(r.desc_ord)) for r in baselines.prepost_pairs(baselines.prepost(st_, "part", "name"), "part", "name").collect()}
    ids = lambda t: st_.catalog.ids(lambda r: r.tag == t)
    assert pairs == {(bytes(r.anc_ord), bytes(r.desc_ord)) for r in structural.join(st_.at(ids("part")), st_.at(ids("name")), st_.catalog, ids("part"), ids("name")).collect()}
