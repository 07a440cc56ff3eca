"""Scheduling, cubes, the SQL dialect, streams, measures, and all workloads against SQL."""

import itertools
import math

import pytest
from pyspark.sql import functions as F

from attachagg.functions import aggs as A
from attachagg.functions.expr import B, R
from attachagg.operators import cube as C
from attachagg.operators.base import GID, Base, Detail, mask
from attachagg.plans import measures as M
from attachagg.plans.schedule import dependencies, layers, longest_chain
from attachagg.plans.sqlfront import SyntaxProblem, attach_sql


def test_layers_are_the_longest_chain_for_one_detail():
    needs = [set(), {0}, {0}, {1, 2}, set()]
    assert layers(["r"] * 5, needs) == [[0, 4], [1, 2], [3]]
    assert len(layers(["r"] * 5, needs)) == longest_chain(needs) == 3
    assert layers(["r"] * 5, needs, fuse=False) == [[0], [1], [2], [3], [4]]


def test_layers_of_two_details():
    needs = [set(), set(), {0}, {1}, {2, 3}]
    got = layers(["r", "s", "s", "r", "r"], needs)
    assert sorted(itertools.chain(*got)) == [0, 1, 2, 3, 4] and len(got) <= 4
    done = set()
    for p in got:
        assert all(needs[i] <= done for i in p)
        done |= set(p)


def test_dependencies_look_back_only():
    assert dependencies([set(), {"x"}, {"y", "x"}], [{"x"}, {"y"}, {"x2"}]) == [set(), {0}, {0, 1}]


@pytest.mark.parametrize("n", [1, 2, 3, 4, 5])
def test_paths_cover_the_lattice_with_fewest_sorts(n):
    dims = tuple("abcdefg"[:n])
    tree = C.sort_tree(dims, C.guessed_rows(dims))
    found = C.paths(tree)
    assert sorted(itertools.chain(*found)) == sorted(C.subsets(dims))
    assert len(found) == C.min_paths(n) == math.comb(n, n // 2)
    for chain in found:
        assert all(set(b) < set(a) for a, b in itertools.pairwise(chain))


def test_smallest_parent_and_helpers():
    rows = {**C.guessed_rows("abc"), ("a", "b"): 50, ("a", "c"): 900, ("b", "c"): 900}
    order = dict(C.smallest_parents("abc", rows))
    assert order[("a",)] == ("a", "b") and order[()] in [("a",), ("b",), ("c",)]
    rows = {("a", "b", "c"): 10**6, ("a", "b"): 100, ("a", "c"): 10**5, ("b", "c"): 10**5, ("a",): 10, ("b",): 10, ("c",): 10, (): 1}
    assert C.helpers("abc", rows, [("a", "b", "c"), ("a",), ("b",)]) == [("a", "b")]


@pytest.fixture(scope="module")
def rows(spark):
    data = [(i % 3 if i % 7 else None, "xy"[i % 2], (i * i) % 5, i % 11) for i in range(80)]
    return spark.createDataFrame(data, "a int, b string, c int, v long")


AGGS = [A.count().named("n"), A.sum_("v").named("s"), A.min_("v").named("lo"), A.avg("v").named("mean"), A.count_if(R("v") > 5).named("big"), A.max_by("c", "v").named("at_max")]


@pytest.mark.parametrize("dims", [["b"], ["a", "b"], ["a", "b", "c"]])
def test_cube_methods_agree(rows, dims):
    want = M.bag(C.cube_builtin(rows, dims, AGGS))
    for name, method in C.METHODS.items():
        assert M.bag(method(rows, dims, AGGS)) == want, name
    assert M.bag(C.cube_paths(rows, dims, AGGS, edge="hash")) == want
    assert M.bag(C.cube_lattice(rows, dims, AGGS, rows=C.estimated_rows(rows, dims))) == want


def test_cubes_of_nothing(rows):
    for name in ("naive", "lattice", "paths", "divide"):
        assert C.METHODS[name](rows.where("false"), ["a", "b"], AGGS[:2]).count() == 0, name


def test_divide_needs_one_exchange_for_the_levels_it_keeps(rows):
    one = C.coarser(C.finest(rows.repartition("a"), ["a", "b"], AGGS[:2], ["n", "s"]), ["a"], AGGS[:2], ["n", "s"])
    assert one._jdf.queryExecution().executedPlan().toString().count("Exchange") == 1


def test_holistic_functions_are_refused(rows):
    with pytest.raises(ValueError):
        C.cube_lattice(rows, ["a"], [A.median("v")])
    with pytest.raises(ValueError):
        C.rollup_from(rows.groupBy("a", "b").agg((F.sum("v") / F.count("v")).alias("avg_v")), ["a", "b"], ["a"], [A.avg("v")])


def test_roll_up_with_a_gap_is_refused(spark):
    detail = spark.createDataFrame([(1, "a", 5), (1, "b", 7)], "x int, y string, v int")
    fine = spark.createDataFrame([(1, "a", 5)], "x int, y string, s long")
    with pytest.raises(ValueError):
        C.rollup_from(fine, ["x", "y"], ["x"], [A.sum_("v").named("s")], detail)
    whole = detail.groupBy("x", "y").agg(F.sum("v").alias("s"))
    assert C.rollup_from(whole, ["x", "y"], ["x"], [A.sum_("v").named("s")], detail).first()["s"] == 12


def test_average_of_averages_is_not_taken(spark):
    rows = spark.createDataFrame([("p", 1), ("q", 2), ("q", 2), ("q", 5)], "k string, v long")
    total = C.cube_lattice(rows, ["k"], [A.avg("v").named("m")]).where(f"{GID} = 1").first()["m"]
    assert total == 2.5


def test_masks():
    assert [mask(["a", "b", "c"], s) for s in (["a", "b", "c"], ["a"], ["c"], [])] == [0, 3, 6, 7]


def test_sql_equals_api_and_reports_problems(spark, sf):
    from attachagg.sources.tables import sales

    t = {"sales": sales(spark, sf, "brand", "month", "cents")}
    got = attach_sql(spark, "SELECT brand, sum(cents) / 100 AS t, count(*) AS n FROM sales WHERE month BETWEEN 1 AND 6 FOR EACH ROLLUP(brand) ORDER BY n DESC LIMIT 3", t)
    assert got.columns == ["brand", "t", "n"] and got.count() == 3
    sub = attach_sql(spark, "SELECT k, count(x.*) AS n FROM sales FOR EACH (SELECT 5 AS k) AS t(k) MATCHING x IN sales ON x.month > k", t)
    assert sub.first()["n"] == t["sales"].where("month > 5").count()
    sets = attach_sql(spark, "SELECT brand, month, avg(cents) AS m FROM sales FOR EACH SETS((brand, month), (month), ())", t)
    assert sets.count() == t["sales"].select("brand", "month").distinct().count() + 12 + 1
    for bad in (
        "SELECT brand FROM sales", "SELECT nothing FROM sales FOR EACH CUBE(brand)", "SELECT sum(z.cents) FROM sales FOR EACH GROUPS(brand)",
        "SELECT brand FROM sales FOR EACH GROUPS(brand) MATCHING x IN sales ON x.month = y.month", "SELECT sum(x.cents + cents) FROM sales FOR EACH GROUPS(brand) MATCHING x IN sales ON x.brand = brand",
    ):
        with pytest.raises(SyntaxProblem):
            attach_sql(spark, bad, t)


def test_measures(rows):
    assert M.plan_pieces(10, 4) == {"pieces": 3, "rows_each": 4, "detail_scans": 3}
    assert M.probe_tests(100, 1000, 1, indexed=False) == 100_000 and M.probe_tests(100, 1000, 1, indexed=True) == 1000
    months = list(range(1, 13))
    pieces = [(1, 3), (4, 8), (9, 12)]
    assert M.replication_factor(pieces, months, True) == 1 and M.replication_factor(pieces, months, False) == 3
    assert M.rank_error(5, list(range(11))) == 0 and M.rel_error(11, 10) == 0.1
    assert M.query_size("SELECT a FROM t JOIN (SELECT b FROM u GROUP BY b) x ON TRUE") == {"selects": 2, "group_bys": 1, "joins": 1}


def test_approximations_are_close(spark, sf):
    from attachagg.sources.tables import sales

    s = sales(spark, sf, "brand", "cents", "cust")
    d = Detail(s)
    got = C.cube_lattice(s, ["brand"], [A.approx_median("cents").named("m"), A.approx_distinct("cust").named("c")]).where(f"{GID} = 1").first()
    values = [r[0] for r in s.select("cents").collect()]
    assert M.rank_error(got["m"], values) < 0.03
    assert M.rel_error(got["c"], s.select("cust").distinct().count()) < 0.05
    assert d.name == "r"


def test_files_of_points_and_sinks(spark, rows, tmp_path):
    from attachagg.operators.attach import Plan
    from attachagg.sources.tables import points_file, save

    path = tmp_path / "points.csv"
    path.write_text("a,b\n1,ALL\nALL,x\nALL,ALL\n1,ALL\n")
    points = points_file(spark, str(path), {"a": "int", "b": "string"})
    got = Plan(Base.table(points, "a", "b", all_marker="ALL", kinds={"a": "int", "b": "string"})).attach(rows, [A.count().named("n")], R("a").same(B("a")) & R("b").same(B("b"))).to_df()
    save(got, str(tmp_path / "out"), by=[GID])
    assert spark.read.parquet(str(tmp_path / "out")).count() == 4


def test_stream_windows_late_rows_and_dependent_phases(spark, tmp_path):
    from datetime import datetime, timedelta

    from attachagg.operators.attach import Plan
    from attachagg.streaming.attach_stream import attach_batches, attach_stream, deduplicated, run_to_memory, with_all_rows

    start = datetime(2024, 1, 1)
    data = [(i, start + timedelta(minutes=10 * i), "ab"[i % 2], i) for i in range(60)]
    data += data[:5]  # delivered twice
    spark.createDataFrame(data, "id long, ts timestamp_ntz, k string, v long").coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("id long, ts timestamp_ntz, k string, v long").parquet(str(tmp_path / "in"))
    base = Base(spark.createDataFrame([("a",), ("b",), ("c",)], "k string"), ("k",))
    on = R("k") == B("k")
    run_to_memory(attach_stream(base, deduplicated(stream, "id", "ts", "1 hour"), [A.count().named("n")], on), "dedup", "update")
    assert {(r["k"], r["n"]) for r in with_all_rows(base, spark.table("dedup"), ["n"]).collect()} == {("a", 30), ("b", 30), ("c", 0)}
    run_to_memory(attach_stream(base, stream, [A.sum_("v").named("s")], on, watermark=("ts", "1 hour"), window=("ts", "5 hours")), "windows")
    assert spark.table("windows").count() == 6  # three windows of five hours from midnight UTC, two keys
    with pytest.raises(ValueError):
        attach_stream(base, stream, [A.count().named("n")], on & (R("v") > B("n")))
    seen = []
    plan = lambda d: Plan(Base.distinct(d, "k")).attach(d, [A.avg("v").named("m")], on).attach(d, [A.count().named("n")], on & (R("v") > B("m"))).to_df()
    q = attach_batches(stream, str(tmp_path / "store"), plan, lambda df, _: seen.append(sorted((r["k"], r["n"]) for r in df.collect())), str(tmp_path / "ck"))
    q.awaitTermination()
    assert seen and [k for k, _ in seen[-1]] == ["a", "b"]


def _workloads():
    from attachagg import workloads

    return workloads


@pytest.mark.parametrize("name", sorted(_workloads().SQL))
def test_workload_equals_sql(spark, sf, name):
    import duckdb

    from attachagg.sources.tables import TABLES

    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = _workloads().QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    made = con.execute(_workloads().SQL[name])
    names = [d[0] for d in made.description]
    assert sorted(names) == cols
    at = [names.index(c) for c in cols]

    def norm(v):
        return float(f"{v:.9g}") if isinstance(v, float) else v

    want = sorted((tuple(norm(r[i]) for i in at) for r in made.fetchall()), key=str)
    assert sorted((tuple(norm(v) for v in r) for r in df.select(*cols).collect()), key=str) == want


def test_workloads_without_sql_run(spark, sf):
    w = _workloads()
    for name in sorted(set(w.QUERIES) - set(w.SQL)):
        assert w.QUERIES[name](spark, sf).count() > 0, name


def test_entry_without_text_operators(monkeypatch):
    import importlib.util

    import __spark_entry__ as entry

    find = importlib.util.find_spec
    monkeypatch.setattr(importlib.util, "find_spec", lambda n, *a: None if n in ("attachagg.llm.queries", "corpus_pipeline") else find(n, *a))
    assert not [q for q in entry.queries() if q.startswith("op") or q == "pipeline"] and set(entry.oracle_sql()) <= set(entry.queries())
