"""The operator against its definition: nested loops over small bags."""

import random

import pytest
from pyspark.sql import functions as F

from attachagg.functions import aggs as A
from attachagg.functions.expr import B, R, apply, fn, lit, raw
from attachagg.operators.attach import Options, Plan, attach, attach_at_sites, attach_many, attach_ranges, reference_attach, split, window_attach
from attachagg.operators.base import GID, Base, Detail
from attachagg.plans.measures import assert_same_bag, bag, hit_set_stats, plan_text, rows_read


def rows_of(seed, n):
    rnd = random.Random(seed)
    pick = lambda k: rnd.choice([None, *range(k)])
    return [(pick(4), pick(3), pick(5), rnd.choice([None, *range(-5, 20)])) for _ in range(n)]


@pytest.fixture(scope="module")
def bags(spark):
    b, r = rows_of(1, 25), rows_of(2, 60)
    return b, r, spark.createDataFrame(b, "a int, b int, c int, v int"), spark.createDataFrame(r, "a int, b int, c int, v int")


def eq(x, y):
    return None if x is None or y is None else x == y


def both(x, y):
    return False if x is False or y is False else None if x is None or y is None else True


#: A predicate for the engine, and for Python (three-valued).
THETAS = {
    "equal": (R("a") == B("a"), lambda b, r: eq(b[0], r[0])),
    "equal_and_constant": ((R("a") == B("a")) & (R("b") == 1), lambda b, r: both(eq(b[0], r[0]), eq(r[1], 1))),
    "null_safe": (R("a").same(B("a")), lambda b, r: b[0] == r[0]),
    "shifted": (R("a") == B("a") - 1, lambda b, r: None if b[0] is None else eq(b[0] - 1, r[0])),
    "shifted_detail": (R("a") + 1 == B("a"), lambda b, r: None if r[0] is None else eq(r[0] + 1, b[0])),
    "range": ((R("v") >= B("a")) & (R("v") < B("c")), lambda b, r: both(None if r[3] is None or b[0] is None else r[3] >= b[0], None if r[3] is None or b[2] is None else r[3] < b[2])),
    "disjunction": ((R("a") == B("a")) | (R("b") == B("b")), lambda b, r: True if eq(b[0], r[0]) or eq(b[1], r[1]) else False),
    "base_only": ((R("a") == B("a")) & (B("b") > 0), lambda b, r: both(eq(b[0], r[0]), None if b[1] is None else b[1] > 0)),
    "in": ((R("a") == B("a")) & R("b").isin(0, 2), lambda b, r: both(eq(b[0], r[0]), None if r[1] is None else r[1] in (0, 2))),
    "true": (lit(True), lambda b, r: True),
    "false": (lit(False), lambda b, r: False),
    "opaque": (raw("r.a = b.a or r.b > b.c"), lambda b, r: True if eq(b[0], r[0]) or (r[1] is not None and b[2] is not None and r[1] > b[2]) else False),
    "function": (fn.abs(R("v")) == B("c"), lambda b, r: None if r[3] is None else eq(abs(r[3]), b[2])),
    "apply": (apply(lambda x, y: x + y == 3, R("a"), B("b")), lambda b, r: None if r[0] is None or b[1] is None else r[0] + b[1] == 3),
}
AGGS = [A.count().named("n"), A.count("v").named("nv"), A.sum_("v").named("s"), A.min_("v").named("lo"), A.max_("v").named("hi"), A.count_distinct("v").named("d"), A.median("v").named("m"), A.avg("v").named("mean")]


def brute(base, detail, holds):
    import statistics

    out = []
    for b in base:
        vs = [r[3] for r in detail if holds(b, r)]
        own = [v for v in vs if v is not None]
        total = sum(own) if own else None
        out.append((*b, len(vs), len(own), total, min(own, default=None), max(own, default=None), len(set(own)), float(statistics.median(own)) if own else None, total / len(own) if own else None))
    return sorted(out, key=str)


@pytest.mark.parametrize("name", THETAS)
def test_definition(bags, name):
    b, r, bdf, rdf = bags
    on, holds = THETAS[name]
    got = attach(Base.table(bdf, "a", "b", "c"), rdf, AGGS, on)
    assert got.columns == ["a", "b", "c", "v", *(a.alias for a in AGGS)]
    assert sorted(map(tuple, got.collect()), key=str) == brute(b, r, holds)


@pytest.mark.parametrize("strategy", ["probe", "indexed_probe", "join", "multipass"])
@pytest.mark.parametrize("name", ["equal", "null_safe", "base_only", "range"])
def test_strategies_agree(bags, name, strategy):
    b, r, bdf, rdf = bags
    if (strategy, name) == ("multipass", "range"):
        pytest.skip("a range without equality is a probe")
    on, holds = THETAS[name]
    plan = Plan(Base.table(bdf, "a", "b", "c"), options=Options(strategy=strategy, broadcast_rows=7)).attach(rdf, AGGS, on)
    assert sorted(map(tuple, plan.to_df().collect()), key=str) == brute(b, r, holds)


def test_many_pieces_read_the_detail_once(bags):
    """However many pieces a base has, their passes together read the detail once, and no base row is lost."""
    b, r, bdf, rdf = bags
    on, holds = THETAS["equal"]
    base = Base.table(bdf, "a", "b", "c")

    def made(rows):
        return Plan(base, options=Options(strategy="multipass", broadcast_rows=rows)).attach(rdf, AGGS, on).to_df()

    few, many = made(7), made(1)
    assert "Union" not in plan_text(many) and plan_text(many).count("Scan") == plan_text(few).count("Scan")
    assert sorted(map(tuple, many.collect()), key=str) == brute(b, r, holds)
    # Later phases read the columns of earlier ones.
    d = Detail(rdf, "r")
    plan = Plan(base, options=Options(strategy="multipass", broadcast_rows=2)).attach(d, [A.avg("v").named("mean")], on)
    plan = plan.attach(d, [A.count().named("above"), A.median("v").named("mid")], on & (R("v") > B("mean")))
    assert_same_bag(plan.to_df(), plan.with_options(strategy="join").to_df())


def test_algebra_and_unmatched_rows(bags):
    _, _, bdf, rdf = bags
    base = Base.distinct(bdf, "a", "b")
    on = (R("a") == B("a")) & (R("v") > 3)
    assert_same_bag(reference_attach(base, rdf, AGGS[:4], on), attach(base, rdf, AGGS[:4], on))


def test_initial_values(spark, bags):
    _, _, bdf, rdf = bags
    row = attach(Base(spark.createDataFrame([(99,)], "a int"), ("a",)), rdf, [A.sum_("v").named("s"), A.count().named("n"), A.max_("v").named("m")], R("a") == B("a"), empty="initial").first()
    assert tuple(row) == (99, 0, 0, None)


def test_names_collide(bags):
    _, _, bdf, rdf = bags
    base = Base.distinct(bdf, "a")
    plan = Plan(base).attach(rdf, [A.sum_("v")], R("a") == B("a"), name="x").attach(rdf, [A.sum_("v")], R("a") == B("a") - 1, name="x")
    assert plan.to_df().columns == ["a", "sum_x_v", "sum_x_v_2"]


def _series(rdf, **options):
    d = Detail(rdf, "r")
    same = R("a").same(B("a"))
    plan = Plan(Base.distinct(d, "a"), options=Options(**options))
    plan = plan.attach(d, [A.avg("v").named("mean")], same & (R("b") > 0), name="x")
    plan = plan.attach(d, [A.sum_("v").named("total")], same, name="y")
    return plan.attach(d, [A.count().named("above")], same & (R("v") > B("mean")), name="z")


def test_fusing_keeps_results_and_saves_passes(bags):
    rdf = bags[3]
    fused, plain = _series(rdf), _series(rdf, fuse=False, pushdown=False, self_base=False)
    assert (fused.scan_count(), plain.scan_count()) == (2, 3)
    assert [len(p) for p in fused.passes()] == [2, 1]  # a dependent phase is never fused
    assert_same_bag(fused.to_df(), plain.to_df())


def test_three_independent_phases_are_one_scan(spark, sf):
    from attachagg.workloads import _tri

    assert _tri(spark, sf).scan_count() == 1
    assert _tri(spark, sf, fuse=False).scan_count() == 3
    text = plan_text(_tri(spark, sf).to_df())
    assert "NestedLoop" not in text and text.count("lineitem.parquet") == 1


def test_year_becomes_a_range_at_the_scan(spark, sf):
    from attachagg.workloads import _period

    text = _period(spark, sf, self_base=False).to_df()._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_partkey), Or(" in text or "GreaterThanOrEqual(l_shipdate" in text
    assert "GreaterThanOrEqual(l_shipdate" not in _period(spark, sf, self_base=False, pushdown=False).to_df()._jdf.queryExecution().toString()


def test_pushdown_reads_fewer_rows(spark, sf):
    from attachagg.sources.tables import sales

    s = Detail(sales(spark, sf, "prod", "year", "dt", "cents"), "sales", date_parts={"year": "dt"})
    assert rows_read(s, lambda d: Plan(Base(s.df.select("prod").distinct(), ("prod",))).attach(d, [A.count().named("n")], (R("prod") == B("prod")) & (R("year") == 1999)).to_df()) == 6000


def test_split_tells_conjuncts_apart():
    s = split((R("a") + 1 == B("a")) & (R("b") > 2) & (B("c") < 3) & (R("v") > B("v")) & ((R("a") == B("a")) | (R("b") == B("b"))))
    assert (len(s.equal), len(s.detail), len(s.base), len(s.rest)) == (1, 1, 1, 2)
    b, r, safe = s.equal[0]
    assert r.kind == "R" and b.key() == (B("a") - 1).key() and not safe  # the offset stands on the base


def test_ranges_with_and_without_transfer(bags):
    rdf = bags[3].where("a IS NOT NULL")
    base = Base.distinct(rdf, "a")
    phase = [("x", [A.sum_("v").named("s")], R("a") == B("a"))]
    want = attach(base, rdf, phase[0][1], phase[0][2])
    for transfer in (True, False):
        assert_same_bag(attach_ranges(base, Detail(rdf), phase, "a", [(0, 1), (2, 3)], transfer=transfer), want)


def test_no_transfer_without_equality(bags):
    rdf = bags[3].where("a IS NOT NULL")
    base = Base.distinct(rdf, "a")
    on = R("a") == B("a") - 1
    assert_same_bag(attach_ranges(base, Detail(rdf), [("x", [A.count().named("n")], on)], "a", [(0, 1), (2, 3)]), attach(base, rdf, [A.count().named("n")], on))


def test_sites_are_joined(bags):
    rdf = bags[3]
    base = Base.distinct(rdf, "a")
    same = R("a").same(B("a"))
    sites = {f"b{k}": (rdf.where(f"b = {k}"), [A.sum_("v").named(f"s{k}")], same) for k in range(3)}
    want = attach_many(base, rdf, {f"b{k}": ([A.sum_("v").named(f"s{k}")], same & (R("b") == k)) for k in range(3)})
    assert_same_bag(attach_at_sites(base, sites), want)


def test_several_granularities_and_nulls(bags):
    """A NULL in a dimension is a value of its own, apart from ALL."""
    rdf = bags[3]
    on = R("a").same(B("a")) & R("b").same(B("b"))
    for options in (Options(), Options(rollup=False)):
        got = Plan(Base.cube(Detail(rdf), "a", "b"), options=options).attach(Detail(rdf), [A.count().named("n"), A.sum_("v").named("s")], on).to_df()
        want = rdf.cube("a", "b").agg(F.grouping_id().cast("long").alias(GID), F.count(F.lit(1)).alias("n"), F.sum("v").alias("s"))
        assert_same_bag(got, want)
    d = Detail(rdf)
    got = Plan(Base.cube(d, "a", "b")).attach(d, [A.count().named("n")], on & (R("v") > 3)).to_df()
    want = rdf.cube("a", "b").agg(F.grouping_id().cast("long").alias(GID), F.count_if(F.col("v") > 3).alias("n"))
    assert_same_bag(got, want)


def test_points_keep_copies_and_order_of_columns(spark, bags):
    rdf = bags[3]
    points = spark.createDataFrame([("1", "ALL"), ("ALL", "ALL"), ("1", "ALL"), ("9", "2")], "a string, b string")
    got = Plan(Base.table(points, "a", "b", all_marker="ALL", kinds={"a": "int", "b": "int"})).attach(rdf, [A.count().named("n")], R("a").same(B("a")) & R("b").same(B("b"))).to_df()
    ones = rdf.where("a = 1").count()
    assert sorted(r["n"] for r in got.collect()) == sorted([ones, ones, rdf.count(), 0])


def test_window_is_the_same_as_two_passes(bags):
    rdf = bags[3]
    d = Detail(rdf)
    same = R("a").same(B("a"))
    two = Plan(Base.distinct(d, "a")).attach(d, [A.avg("v").named("mean")], same).attach(d, [A.count().named("n")], same & (R("v") > B("mean"))).to_df()
    assert_same_bag(window_attach(rdf, ["a"], {"mean": A.avg("v")}, {"n": (A.count(), R("v") > R("mean"))}), two)


def test_hit_sets(bags):
    rdf = bags[3].where("a IS NOT NULL")
    row = hit_set_stats(Base.distinct(rdf, "a"), Detail(rdf), R("a") == B("a")).first()
    assert row["hits"] == row["detail_rows"] and row["largest"] == 1


def test_empty_base_and_detail(bags):
    _, _, bdf, rdf = bags
    assert attach(Base.table(bdf.where("false"), "a"), rdf, AGGS, R("a") == B("a")).count() == 0
    got = attach(Base.table(bdf, "a"), rdf.where("false"), AGGS[:3], R("a") == B("a"))
    assert {tuple(r)[4:] for r in got.collect()} == {(0, 0, None)}
    empty = Detail(rdf.where("false"))
    assert bag(Plan(Base.cube(empty, "a", "b")).attach(empty, AGGS[:1], R("a").same(B("a")) & R("b").same(B("b"))).to_df()) == {}


def test_user_aggregate_may_report_early(bags):
    rdf = bags[3]

    def add(state, v):
        if v > 10:
            raise StopIteration(99)
        return state + 1

    got = attach(Base.distinct(rdf, "a"), rdf, [A.udaf("v", 0, add, float).named("u")], R("a").same(B("a")))
    assert got.where("u IS NOT NULL").count() == got.count()


@pytest.mark.parametrize("name", ["sort", "hsah"])
def test_an_unknown_strategy_is_refused(spark, sf, name):
    from attachagg import workloads

    with pytest.raises(ValueError, match=name):
        workloads._tri(spark, sf, strategy=name).to_df()


@pytest.mark.parametrize("strategy", ["auto", "probe", "indexed_probe", "join", "multipass"])
def test_repeated_base_rows_under_every_strategy(spark, strategy):
    """Each copy of a row has the row's own sums; null keys match nothing."""
    base = Base(spark.createDataFrame([(1, "a"), (1, "a"), (1, "b"), (2, "a"), (None, "a"), (None, "a")], "k int, v string"), ("k",))
    rows = spark.createDataFrame([(1, 10), (1, 20), (2, 5), (None, 7), (0, 1)], "k int, x int")
    got = sorted(map(tuple, attach(base, rows, [A.sum_("x").named("s")], R("k") == B("k"), strategy=strategy).collect()), key=str)
    assert got == sorted([(1, "a", 30), (1, "a", 30), (1, "b", 30), (2, "a", 5), (None, "a", None), (None, "a", None)], key=str)
    got = sorted(map(tuple, attach(base, rows, [A.sum_("x").named("s")], R("k") < B("k"), strategy=strategy).collect()), key=str)
    assert got == sorted([(1, "a", 1), (1, "a", 1), (1, "b", 1), (2, "a", 31), (None, "a", None), (None, "a", None)], key=str)


def test_base_columns_named_like_a_plans_own(spark):
    base = Base(spark.createDataFrame([(1, 2, 3)], "__k0 int, __b0 int, __d_x int"), ("__k0",))
    rows = spark.createDataFrame([(1, 10), (1, 20), (2, 5)], "k int, x int")
    for strategy in ("auto", "indexed_probe"):
        out = attach(base, rows, [A.sum_("x").named("s")], R("k") == B("__k0"), strategy=strategy)
        assert out.columns == ["__k0", "__b0", "__d_x", "s"] and [tuple(r) for r in out.collect()] == [(1, 2, 3, 30)]
