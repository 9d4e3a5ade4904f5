import math
import random
import subprocess
import sys
from pathlib import Path

import pytest
from compare import rows_of, rows_of_sql
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from windowcount import registry
from windowcount.functions.model import BoxModel, TreeModel, sizes
from windowcount.operators import boxtree, exact, levelled, reduce, sweep
from windowcount.operators.vct import build, check, search
from windowcount.operators.vct.store import INF, Store
from windowcount.plans import dispatch
from windowcount.schema import WINDOW
from windowcount.sources.points import points
from windowcount.sources.windows import boundary_windows, uniform_windows

SQL_CHECKED = [
    "m_window_scan", "m_window_join", "m_window_grid", "m_window_sweep_ties", "m_window_vct_ties", "m_window_vct_deep", "m_window_levelled", "m_window_levelled_ties", "m_window_levelled_words", "m_window_forest", "m_vct_recursive_sql",
    "m_window_vct_ranked", "m_window_rank_bounds", "m_window_unbounded", "m_window_degenerate", "m_window_outside", "m_rank_x", "m_probe_inclusive", "m_probe_strict", "m_sum", "m_avg", "m_var", "m_append_equals_rebuild", "m_vct_invariants", "m_vct_invariants_ties",
    "m_vct_access_bound", "m_vct_two_paths", "m_vct_example_state", "m_vct_example_probes", "b_rtree_plain", "b_box_insert_count", "b_mvbt_difference", "b_mvbt_structure", "b_box_progressive_bounds", "b_box_invariants",
    "b_box_le_plain", "m_methods_agree", "c_height", "c_level_up", "c_branch_pages", "c_top_pages", "c_size", "c_box_cost", "c_advise", "wl_uniform_windows", "wl_data_windows", "exp_density_grid", "exp_intro_avg",
    "join_asof_event", "join_interval_lifespan", "join_lateral_topk", "join_range_bucketed", "agg_cube", "agg_sorted", "win_rank_family", "fn_string", "fn_date", "fn_array", "fn_json_map", "sub_correlated_count", "cte_recursive",
    "m_any_auto", "m_window_auto_few", "m_methods_agree_few", "m_saved_levelled", "m_saved_vct", "m_saved_box", "m_var_tree",
    "null_points", "st_tumbling", "st_sliding", "st_session", "st_dedup", "st_stream_static_join", "st_stream_stream_interval", "st_stateful_index", "udf_scalar", "udf_pandas", "udf_arrow", "udaf_grouped", "udtf_probes", "udf_group_map", "sql_window_count",
]


@pytest.mark.parametrize("name", SQL_CHECKED)
def test_query_equals_its_sql(spark, duck, sf, name):
    got = rows_of(registry.queries()[name](spark, sf))
    want = rows_of_sql(duck, registry.oracle_sql()[name])
    assert got == want


def test_every_sql_has_its_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


def _store_rows(pts, leaf_cap, branch_cap, rho=0.5):
    s = Store(leaf_cap, branch_cap, rho)
    for i, (x, y) in enumerate(sorted(pts)):
        s.insert(float(x), float(y), i, 100)
    return s, s.finish()


def _probe(rows, t, strict, y0, y1):
    """The search in plain Python, on the rows alone."""
    by_page = {}
    for r in rows:
        by_page.setdefault((r[0], r[2]), []).append(r)
    alive = lambda a, b: (a < t <= (INF if b is None else b)) if strict else (a <= t < (INF if b is None else b))
    root = next((r for r in rows if r[0] == "root" and alive(r[5], r[6])), None)
    reads = [0]

    def down(page, level, hi, leftmost):
        reads[0] += 1
        if level == 0:
            return sum(1 for e in by_page.get(("leaf", page), []) if y0 <= e[3] <= y1 and (e[5] < t or (e[5] == t and not strict)))
        live = sorted((e for e in by_page[("branch", page)] if alive(e[5], e[6])), key=lambda e: (e[3], e[4]))
        total = 0
        for j, e in enumerate(live):
            h = (live[j + 1][3], live[j + 1][4]) if j + 1 < len(live) else hi
            left = leftmost and j == 0
            if (e[3] > y1 and not left) or (h is not None and (h[0] < y0 or h == (y0, -1))):
                continue
            if e[3] >= y0 and not left and h is not None and h[0] <= y1:
                total += e[7]
            else:
                total += down(e[9], level - 1, h, left)
        return total

    return (down(root[2], root[1], None, True), reads[0], root[1] + 1) if root else (0, 0, 0)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 25), st.integers(0, 25)), min_size=1, max_size=250), st.integers(4, 8), st.integers(5, 9), st.randoms(use_true_random=False))
def test_tree_answers_every_probe_within_its_bound(pts, leaf_cap, branch_cap, rnd):
    _, rows = _store_rows(pts, leaf_cap, branch_cap)
    for _ in range(12):
        t, strict = rnd.randint(-1, 26), rnd.random() < 0.5
        y0 = rnd.randint(-1, 26)
        y1 = rnd.randint(y0, 26)
        got, reads, h = _probe(rows, t, strict, y0, y1)
        assert got == sum(1 for x, y in pts if y0 <= y <= y1 and (x < t or (x == t and not strict)))
        assert reads <= max(0, 2 * h - 1)


def test_distinct_x_gives_two_leaf_pages_a_split():
    rnd = random.Random(3)
    _, rows = _store_rows([(i, rnd.random()) for i in range(2000)], 16, 12)
    leaves = [r for r in rows if r[0] == "page" and r[1] == 0]
    assert len(leaves) == 2 * sum(r[6] is not None for r in leaves) + 1


def test_boundary_windows_with_every_method(spark, sf):
    rows = points(spark, sf, "D10").where("pid % 7 = 0")
    w = boundary_windows(spark, rows)
    assert w.where("x0 IS NULL OR x1 IS NULL OR y0 IS NULL OR y1 IS NULL").count() >= 40
    want = rows_of(exact.join_count(rows, w))
    for run in (exact.scan_count, exact.grid_count, exact.difference_count, exact.mvbt_difference, sweep.sweep_count):
        assert rows_of(run(rows, w).select("qid", "cnt")) == want
    tree = build.build_vct(rows, 8, 6)
    assert rows_of(search.count_vct(tree, w)) == want
    assert all(r.violations == 0 for r in check.check_vct(tree, 8, 6).collect())
    index = levelled.build_levelled(rows, 4, 2, 32)
    assert rows_of(levelled.search_levelled(index, w).select("qid", "cnt")) == want
    fine = levelled.build_levelled(rows, 4, page_rows=32, leaf_rows=8)  # height by the number of points
    assert fine.height >= 3
    assert rows_of(levelled.search_levelled(fine, w).select("qid", "cnt")) == want
    for box in (boxtree.build_tile(rows, 12, 8), boxtree.build_insert(rows, 12, 8)):
        assert rows_of(boxtree.count_box(box, w).select("qid", "cnt")) == want


def test_many_ranges_change_no_answer(spark, sf, monkeypatch):
    """As on large tables: many ranges of every order."""
    monkeypatch.setattr(reduce, "ROWS_A_RANGE", 400)
    rows = points(spark, sf, "D10").union(points(spark, sf, "D10").where("pid < 300").withColumn("x", F.lit(8.0e14)))  # a hot x
    w = boundary_windows(spark, rows)
    assert reduce.ranges_for(rows) > 12
    want = rows_of(exact.join_count(rows, w))
    assert rows_of(sweep.sweep_count(rows, w, fanout=4, leaf_rows=64)) == want
    index = levelled.build_levelled(rows, 4, 3, 32)
    assert rows_of(levelled.search_levelled(index, w).select("qid", "cnt")) == want
    ranked, n = reduce.rank_x(rows)
    got = [(r["x_value"], r["y"], r["pid"]) for r in ranked.orderBy("x").collect()]
    assert n == len(got) and got == sorted(got)
    assert rows_of(exact.join_count(ranked, reduce.window_to_rank(w, ranked))) == want


def _uniform(spark, n, x="id * 7919 % {n}", y="id * 4663 % {n}"):
    return spark.range(n).selectExpr("id AS pid", f"CAST({x.format(n=n)} AS DOUBLE) AS x", f"CAST({y.format(n=n)} AS DOUBLE) AS y", "CAST(1 AS DECIMAL(38,2)) AS w")


def test_rows_joined_for_a_probe_do_not_grow_with_the_points(spark):
    """Edge leaves hold at most leaf_rows points and a page page_rows of them, whatever n."""
    met = {}
    for n in (2_000, 16_000):
        rows = _uniform(spark, n)
        w = reduce.closed(uniform_windows(spark, rows, 0.3, 40))
        index = levelled.build_levelled(rows, 8, page_rows=64, leaf_rows=32)
        found = build.stored(sweep.touched(index.leaves, w), "touched")
        edge = sweep.probes_of(found, "edges").withColumn("leaf", F.explode("edges")).join(index.points.select("leaf"), "leaf").count()
        seen = levelled.locate_pages(index, levelled.visits(index, found))
        pages = seen.join(index.pages, ["level", "block", "page"]).agg(F.sum(F.size("deltas"))).first()[0]
        met[n] = (edge / 80, pages / 80, index.pages.agg(F.max(F.size("deltas"))).first()[0], index.height)
    assert met[16_000][0] <= 2 * 32 and met[16_000][2] <= 64
    assert met[16_000][0] < 2 * met[2_000][0] and met[16_000][1] <= 64 * 2 * met[16_000][3]
    assert met[16_000][3] > met[2_000][3]


@pytest.mark.parametrize("x, y", [("5", "id"), ("id", "5"), ("5", "5"), ("id", "id")])
def test_hot_and_correlated_coordinates_spread_over_tasks(spark, monkeypatch, x, y):
    """One x, one y, one place, a line: counts are right and no range partition gets more than a small share of the rows."""
    monkeypatch.setattr(reduce, "ROWS_A_RANGE", 700)
    rows = build.stored(_uniform(spark, 4_000, x, y), "hot")
    w = spark.createDataFrame([(0, 1.0, 5.0, 5.0, 900.0), (1, None, None, 5.0, 5.0), (2, 5.0, 5.0, None, None), (3, 10.0, 99.0, 10.0, 2000.0)], WINDOW)
    want = rows_of(exact.join_count(rows, w))
    assert rows_of(sweep.sweep_count(rows, w, fanout=4, leaf_rows=64)) == want
    index = levelled.build_levelled(rows, 4, page_rows=32, leaf_rows=64)
    assert rows_of(levelled.search_levelled(index, w).select("qid", "cnt")) == want
    sizes = [r["c"] for r in index.points.groupBy("leaf").agg(F.count(F.lit(1)).alias("c")).collect()]
    assert max(sizes) <= 64
    ranges = [r["c"] for r in rows.repartitionByRange(40, "x", "y", "pid").groupBy(F.spark_partition_id()).agg(F.count(F.lit(1)).alias("c")).collect()]
    assert max(ranges) < 4_000 / 8


def test_null_weights_and_repeated_window_numbers(spark):
    rows = spark.createDataFrame([(1, 1.0, 1.0, None), (2, 2.0, 2.0, 3), (3, None, 2.0, 5)], "pid long, x double, y double, v int").selectExpr("pid", "x", "y", "CAST(v AS DECIMAL(38,2)) AS w")
    w = spark.createDataFrame([(7, None, None, None, None)], WINDOW)
    for method in ("auto", *dispatch.METHODS):
        assert [tuple(r) for r in dispatch.window_count(rows, w, method).collect()] == [(7, 2)], method
    got = {a: [float(r.value) for r in dispatch.window_agg(rows, w, a).collect()] for a in ("sum", "avg", "var")}
    assert got == {"sum": [3.0], "avg": [3.0], "var": [0.0]}
    tree = build.build_vct(rows)
    assert [float(r.value) for r in dispatch.vct_agg(tree, w, "sum").collect()] == [3.0]
    twice = w.union(w)
    for method in ("auto", "sweep", "join"):
        with pytest.raises(Exception, match="more than one window"):
            dispatch.window_count(rows, twice, method).collect()


def test_no_local_folder_on_a_cluster(spark, monkeypatch):
    from windowcount import session

    class Context:
        master = "spark://somewhere:7077"

        def getConf(self):
            return {}

        def getCheckpointDir(self):
            return None

    with pytest.raises(RuntimeError, match="spark.checkpoint.dir"):
        session.shared_folder(type("S", (), {"sparkContext": Context()})())


def test_empty_points_and_no_windows(spark, sf):
    none = points(spark, sf, "D1").where("false")
    w = spark.createDataFrame([(0, 0.0, 1.0, 0.0, 1.0)], WINDOW)
    assert [r.cnt for r in sweep.sweep_count(none, w).collect()] == [0]
    assert [r.cnt for r in search.count_vct(build.build_vct(none), w).collect()] == [0]
    assert sweep.sweep_count(points(spark, sf, "D1"), w.where("false")).count() == 0


def test_models_reference_values(spark):
    m, b = TreeModel(), BoxModel()
    want = {6_000: (2, 98.8), 15_000: (2, 263.9), 50_000: (3, 1140.0), 150_000: (3, 3542.0), 250_000: (3, 5960.4), 600_000: (3, 14626.8)}
    got = {int(r.n): (r.h, round(r.s, 1)) for r in sizes(spark, tuple(want)).select("n", m.height(F.col("n")).alias("h"), m.size(F.col("n")).alias("s")).collect()}
    assert got == want
    costs = sizes(spark, (150_000,)).select(*[F.round(b.accesses(F.col("n"), F.lit(q)), 1) for q in (0.1, 0.2, 0.3, 0.4, 0.5, 0.6)]).first()
    assert list(costs) == [13.4, 24.9, 36.6, 48.5, 60.3, 72.2]
    # the height steps exactly at the level-up points
    for i in range(1, 5):
        g = m.g0 * m.c1 * m.g1 ** (i - 2)
        low, high = (sizes(spark, (math.floor(g), math.ceil(g + 1))).select(m.height(F.col("n")).alias("h")).collect())
        assert (low.h, high.h) == (i, i + 1)


def test_reference_behaviour_on_uniform_points(spark):
    """Flat cost of the count tree, growing cost of the box tree, size model within 5 %."""
    n = 40_000
    rows = spark.range(n).select(F.col("id").alias("pid"), F.col("id").cast("double").alias("x"), F.rand(5).alias("y"), F.lit(1).cast("decimal(38,2)").alias("w"))
    rows = build.stored(rows, "uniform")
    tree, box = build.build_vct(rows), boxtree.build_tile(rows)
    averages = {}
    for side in (0.1, 0.6):
        w = uniform_windows(spark, rows, side, 200)
        a = search.search_vct(tree, w)
        b = boxtree.count_box(box, w)
        assert a.join(b.withColumnRenamed("cnt", "c2"), "qid").where("cnt <> c2").count() == 0
        averages[side] = (a.agg(F.avg("accesses")).first()[0], b.agg(F.avg("accesses")).first()[0])
    assert search.height(tree) == 3
    assert all(v <= 10 for v, _ in averages.values()) and abs(averages[0.1][0] - averages[0.6][0]) < 1.5
    assert averages[0.6][1] > 3 * averages[0.1][1] > averages[0.1][0] * 0.5
    pages = tree.pages.count()
    est = sizes(spark, (n,)).select(TreeModel().size(F.col("n"))).first()[0]
    assert abs(est - pages) / pages < 0.05
    assert pages > box.select("level", "page").distinct().count()


def test_aggregates_that_cannot_be_subtracted_are_refused(spark, sf):
    rows = points(spark, sf, "D1")
    w = uniform_windows(spark, rows, 0.3, 20)
    tree = build.build_vct(rows)
    with pytest.raises(ValueError, match="subtracting"):
        dispatch.vct_agg(tree, w, "min")
    assert rows_of(dispatch.window_agg(rows, w, "min")) == rows_of(exact.window_extremes(rows, w).select("qid", F.col("min_y").alias("value")))


def test_plans_have_no_nested_loop_or_single_task(spark, sf):
    rows = points(spark, sf, "D1")
    w = uniform_windows(spark, rows, 0.3, 20)
    index = levelled.build_levelled(rows)
    for df in (levelled.search_levelled(index, build.stored(w, "w")), sweep.sweep_count(rows, build.stored(w, "w"))):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "NestedLoop" not in plan and "Cartesian" not in plan and "SinglePartition" not in plan


def test_filters_reach_the_scan(spark, sf):
    plan = registry.queries()["filter_window"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(o_orderkey,100)" in plan
    assert "ReadSchema: struct<o_orderkey:bigint,o_totalprice:double>" in plan


def test_late_rows_are_dropped_behind_the_watermark(spark, sf):
    out = registry.queries()["st_watermark_late"](spark, sf)
    assert 0 < out.agg(F.sum("cnt")).first()[0] <= 1000


def test_rank_rows(spark):
    rows = spark.createDataFrame([(i % 5, i) for i in range(500)], "a int, b int")
    ranked, n = reduce.rank_rows(rows, ["a", "b"])
    got = [r["rank"] for r in ranked.orderBy("a", "b").collect()]
    assert n == 500 and got == list(range(1, 501))


def test_rest_works_without_llm(tmp_path):
    """The engine and the entry import without the llm folder and the pipeline."""
    root = Path(__file__).resolve().parent.parent
    import shutil

    shutil.copytree(root / "windowcount", tmp_path / "windowcount", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    out = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; q = e.queries(); print(len(q), any(n.startswith('op') or n == 'pipeline' for n in q))"], cwd=tmp_path, capture_output=True, text=True)
    assert out.returncode == 0, out.stderr
    assert out.stdout.split()[-1] == "False"


def test_nothing_else_imports_llm():
    root = Path(__file__).resolve().parent.parent / "windowcount"
    for p in root.rglob("*.py"):
        if "llm" not in p.relative_to(root).parts:
            assert "llm" not in p.read_text().replace("its llm subpackage", "")


def test_probes_never_send_the_points_around(spark, sf):
    """An outer range join can only broadcast the points; probes are the small side, whatever the plan."""
    from windowcount.operators import exact, reduce
    from windowcount.sources.points import points
    from windowcount.sources.windows import boundary_windows

    rows = points(spark, sf, "D10")
    found = exact.probe_exact(rows, reduce.to_probes(boundary_windows(spark, rows)))
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "Join Inner" in plan and "Join LeftOuter" not in plan
    assert found.count() == 280


READ_LINEITEM = ("c_height", "c_leaf_pages", "c_size", "c_size_balanced", "c_probe_cost", "c_box_size", "c_bounds", "c_branch_pages", "c_box_cost", "c_advise", "c_level_up", "c_level_up_printed")


@pytest.mark.parametrize("query", READ_LINEITEM)
def test_cost_model_reads_a_given_table(spark, sf, query):
    assert any(f.endswith("/lineitem.parquet") for f in registry.queries()[query](spark, sf).inputFiles())


def test_forest_of_strips_counts_like_one_tree(spark, sf, monkeypatch):
    """Sets larger than a strip are built by strips, appended to by strips, and every strip keeps the invariants."""
    rows = points(spark, sf, "D10")
    windows = boundary_windows(spark, rows)
    truth = {r.qid: r.cnt for r in exact.join_count(rows, reduce.closed(windows)).collect()}
    forest = build.build_forest(rows, 16, 12, rows_each=500)
    assert forest.pages.select("tree").distinct().count() == -(-rows.count() // 500)
    assert {r.qid: r.cnt for r in search.count_vct(forest, windows).collect()} == truth
    assert {r.qid: r.cnt for r in search.search_vct_sql(forest, windows).collect()} == truth
    assert all(r.violations == 0 for r in check.check_vct(forest, 16, 12).collect())
    cut = build.strips(rows, 500)
    middle = rows.stat.approxQuantile("x", [0.5], 0.01)[0]
    first, rest = cut.where((F.col("x") < middle) & (F.col("tree") != "0")), cut.where((F.col("x") >= middle) | (F.col("tree") == "0"))
    grown = build.append(build.Tree(build.build_vct(first, 16, 12).rows, build.spans_of(first)), rest, 16, 12)
    assert {r.qid: r.cnt for r in search.count_vct(grown, windows).collect()} == truth


def _boxes_compared(points):
    """Entries whose overlap is worked out while the points are inserted, and the tree."""
    seen = []

    class Counted(boxtree.InsertTree):
        @staticmethod
        def _overlaps(boxes, *others):
            seen.append(len(boxes))
            return boxtree.InsertTree._overlaps(boxes, *others)

    tree = Counted(12, 24)
    for x, y in points:
        tree.insert(float(x), float(y), 100)
    return sum(seen), tree


def test_insertion_compares_few_entries():
    rnd = random.Random(5)
    compared, tree = _boxes_compared([(i, rnd.random()) for i in range(3000)])
    assert compared < 2 * 3000
    rows = list(tree.rows())
    assert sum(r[7] for r in rows if r[0] == tree.root.level) == 3000


def test_inserted_forest_counts_like_sql(spark, duck, sf, monkeypatch):
    from windowcount.experiments import methods
    from windowcount.session import _memo

    monkeypatch.setattr(build, "STRIP_ROWS", 100)
    monkeypatch.setattr(build, "ROWS_AT_ONCE", 64)
    monkeypatch.setattr(boxtree, "ROWS_AT_ONCE", 64)
    key = (spark.sparkContext.applicationId, "boxi-forest", sf, "D1")
    _memo.pop(key, None)
    try:
        assert methods.inserted_forest_of(spark, sf, "D1").select("tree").distinct().count() > 5
        for name in ("b_box_insert_count", "b_box_invariants"):
            assert rows_of(registry.queries()[name](spark, sf)) == rows_of_sql(duck, registry.oracle_sql()[name])
    finally:
        _memo.pop(key, None)


def test_experiments_build_only_what_they_report(spark, sf, monkeypatch):
    from windowcount.experiments import measures

    def never(*_, **__):
        raise AssertionError("a box tree was built")

    monkeypatch.setattr(measures, "box_of", never)
    monkeypatch.setattr(measures, "inserted_box_of", never)
    assert [r.ds for r in measures.exp_height_check(spark, sf).collect()] == ["D1", *measures.DATASETS]


def test_height_check_compares_accesses_with_the_predicted_ones(spark, sf):
    from windowcount.experiments import measures
    from windowcount.experiments.methods import tree_of

    found = {r.ds: r for r in measures.exp_height_check(spark, sf).collect()}
    for ds, uniform in (("D1", True), ("D4", False)):
        means = search.search_vct(tree_of(spark, sf, ds), measures.workload(spark, sf, ds, uniform)).groupBy(F.expr(f"qid div {measures.STEP}")).agg(F.avg("accesses").alias("m"))
        assert found[ds].avg_accesses == max(r.m for r in means.collect())
        assert found[ds].accesses_est == 4 * found[ds].height_est - 2
    assert all(r.ok == (r.height == r.height_est and r.avg_accesses <= r.accesses_est) for r in found.values())


def test_recursive_descent_takes_only_strips_that_a_window_cuts(spark, sf):
    rows = points(spark, sf, "D1")
    tree = build.build_forest(rows, 16, 12, rows_each=100)
    all_trees = tree.rows.select("tree").distinct().count()
    assert all_trees > 10
    one = uniform_windows(spark, rows, 0.5, 1)
    for w in (one, boundary_windows(spark, rows), boundary_windows(spark, rows, (12,)), uniform_windows(spark, rows, 0.3, search.MOST_SENT + 1)):
        assert rows_of(search.search_vct_sql(tree, w)) == rows_of(exact.join_count(rows, w).select("qid", "cnt"))
    search.search_vct_sql(tree, one)
    assert 0 < spark.table("wc_ranges").select("tree").distinct().count() <= 2
    # a single tree, a tree of one leaf
    for cut in (rows, rows.where("pid < 10")):
        single = build.build_vct(cut, 16, 12)
        w = boundary_windows(spark, rows)
        assert rows_of(search.search_vct_sql(single, w)) == rows_of(exact.join_count(cut, w).select("qid", "cnt"))


def test_words_are_picked_without_ranking_them(spark, duck, tmp_path, monkeypatch):
    """Null and empty texts, null and repeated ids, more words asked for than there are; no word goes through a sort."""
    from windowcount.sources import points as source

    texts = {None: "n u l l", 3: "a b  c", 1: "", 7: None, 5: " ".join("x" * 70), 9: "one", **{i: f"w{i} " * (i % 7) for i in range(20, 90)}}
    spark.createDataFrame([(i, t, len(t or "") + 0) for i, t in texts.items()], "doc_id long, text string, n_chars long").write.parquet(str(tmp_path / "documents.parquet"))
    monkeypatch.setattr(source, "DOCS_A_GROUP", 8)
    ranked = []
    monkeypatch.setattr(source, "rank_rows", lambda rows, keys: ranked.append(keys) or reduce.rank_rows(rows, keys))
    words = [(i is not None, i or 0, o + 1, len(t)) for i, t in texts.items() if t is not None for o in range(len(t.split(" ")))]
    words.sort()
    for k in (1, 2, 37, len(words), 1000):
        m, n = min(k, len(words)), len(words)
        want = [(r * m // n, float(w[3]), float(w[2])) for r, w in enumerate(words, 1) if r * m // n != (r - 1) * m // n]
        assert sorted((r.pid, r.x, r.y) for r in source.d_words(spark, str(tmp_path), k).collect()) == want
    assert ranked == [["doc_id"]] * 5
    twice = spark.read.parquet(str(tmp_path / "documents.parquet"))
    twice.unionByName(twice.where("doc_id = 5")).write.parquet(str(tmp_path / "twice" / "documents.parquet"))
    assert source.d_words(spark, str(tmp_path / "twice"), 10_000).groupBy("x").count().where("x = 139").first()["count"] == 140


@pytest.mark.parametrize("caps, seed", [((16, 12), 500), ((8, 6), 60), ((255, 204), 300)])
def test_a_tree_built_in_parts_is_the_same_tree(spark, sf, caps, seed):
    """Ties in x and y, a hot y, null weights: every entry, page and root but for the pages' numbers."""
    rows = points(spark, sf, "D4").withColumns({"x": F.floor(F.col("x") / 3e10).cast("double"), "y": F.expr("if(pid % 5 = 0, 30D, floor(y))"), "w": F.expr("if(pid % 7 = 0, null, w)")})
    one, parts = build.build_vct(rows, *caps), build.build_parts(rows, *caps, seed=seed)
    if caps[0] < 255:
        assert parts.pages.where("page >= 1 << 40").select(F.expr("page >> 40").alias("part")).distinct().count() > 3
    nameless = lambda tree: sorted(map(str, tree.rows.select([c for c in tree.rows.columns if c not in ("page", "child")]).collect()))
    assert nameless(parts) == nameless(one)
    assert all(r.violations == 0 for r in check.check_vct(parts, *caps).collect())
    w = boundary_windows(spark, rows)
    assert rows_of(search.search_vct(parts, w)) == rows_of(search.search_vct(one, w))


def test_page_experiments_are_cut_in_strips_above_a_bound(spark, sf, monkeypatch):
    from windowcount.experiments import measures, methods
    from windowcount.session import _memo

    rows = points(spark, sf, "D1")
    whole = build.sweep_settings(rows, [(0.5, 64, 48)]).pages.count()
    assert {r.tree: r.pages for r in methods.m_vct_sweep_rho(spark, sf).collect()}["0.5/64/48"] == whole
    monkeypatch.setattr(methods, "PAGE_ROWS", 500)
    mine = [(spark.sparkContext.applicationId, *k) for k in (("rho", sf), ("page-forest", sf, "D1"))]
    for key in mine:
        _memo.pop(key, None)
    try:
        assert methods.page_forest_of(spark, sf, "D1").pages.select("tree").distinct().count() == -(-rows.count() // 500)
        assert measures.q_access_probe(spark, sf).count() == 1000
        assert {r.tree for r in methods.m_vct_sweep_rho(spark, sf).collect()} == {f"{r}/64/48" for r in methods.RHOS}
    finally:
        for key in mine:
            _memo.pop(key, None)


def _plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_difference_moves_no_ids(spark):
    """The id sets of both probes meet where the points were dealt by id; ids may be null or there more than once."""
    pts = spark.range(4000).selectExpr("if(id % 50 = 0, null, id % 1500) AS pid", "double(id * 7 % 101) AS x", "double(id * 13 % 97) AS y", "cast(1 AS decimal(38,2)) AS w")
    w = boundary_windows(spark, spark.range(1000).selectExpr("id AS pid", "double(id * 7 % 101) AS x", "double(id * 13 % 97) AS y"))
    found = exact.mvbt_difference(pts, w)
    moved = [line for line in _plan(found).split("\n") if "hashpartitioning" in line and "pid#" in line]
    assert len(moved) == 1 and "qid#" not in moved[0]
    probes = reduce.to_probes(w)
    before = (pts["x"] < probes["t"]) | ((pts["x"] == probes["t"]) & ~probes["strict"])
    ids = probes.join(pts, before & pts["y"].between(probes["y0"], probes["y1"])).select("qid", "sign", "pid")
    rest = ids.where("sign = 1").drop("sign").exceptAll(ids.where("sign = -1").drop("sign")).groupBy("qid").count()
    want = w.select("qid").join(rest, "qid", "left").selectExpr("qid", "coalesce(count, 0) AS cnt")
    assert rows_of(found) == rows_of(want)


def test_agreement_joins_points_once(spark, sf):
    """The definition's answers are written once; comparing a method with them reads no points."""
    out = registry.queries()["m_methods_agree_few"](spark, sf)
    assert "NestedLoop" not in _plan(out) and "CartesianProduct" not in _plan(out) and "events.parquet" not in _plan(out)


def test_join_count_keeps_windows_without_points(spark):
    pts = spark.sql("SELECT * FROM VALUES (1L, 1D, 1D), (2L, 2D, 2D), (null, 1D, 1D), (3L, null, 1D) AS t(pid, x, y)")
    w = spark.sql("SELECT * FROM VALUES (7L, 0D, 1D, null, null), (8L, 5D, 6D, 0D, 9D), (9L, null, null, null, null) AS t(qid, x0, x1, y0, y1)")
    found = exact.join_count(pts, w)
    assert rows_of(found)[1] == sorted([(1, 7), (0, 8), (2, 9)], key=str)
    assert "LeftOuter" not in _plan(found)


def test_cents_to_and_from_arrow():
    import decimal

    import pyarrow as pa

    for cents in ([0, 1, -1, None, 123456789012345678], [1, None, 10**30, -(10**30)], [None, None], []):
        made = build._decimals(cents)
        want = [None if c is None else decimal.Decimal(c).scaleb(-2, decimal.Context(prec=40)) for c in cents]
        assert made.type == pa.decimal128(38, 2) and made.to_pylist() == want
        batch = pa.RecordBatch.from_arrays([made], names=["w"])
        assert build._cents(batch) == [c or 0 for c in cents]
        assert build._cents(batch.slice(1)) == [c or 0 for c in cents[1:]]


def test_every_strip_has_a_task(spark):
    pts = spark.range(2000).selectExpr("id AS pid", "double(id * 7 % 1999) AS x", "double(id) AS y", "cast(1 AS decimal(38,2)) AS w")
    cut = build.strips(pts, 40)
    assert build.spread(cut, 50).rdd.getNumPartitions() == 50 > build.spread(cut).rdd.getNumPartitions()


def test_forest_and_levelled_layout_share_one_order(spark, sf, monkeypatch):
    """The y order of a data set is made once for both."""
    from windowcount.experiments import methods
    from windowcount.session import _memo

    calls = []
    real = reduce.rank_y
    for module in (reduce, sweep, build):
        monkeypatch.setattr(module, "rank_y", lambda rows: calls.append(1) or real(rows))
    for key in (("y-order", sf, "D4"), ("levelled", sf, "D4"), ("forest-vct", sf, "D4", None, True)):
        _memo.pop((spark.sparkContext.applicationId, *key), None)
    methods.forest_of(spark, sf, "D4")
    methods.levelled_of(spark, sf, "D4")
    assert len(calls) == 1
