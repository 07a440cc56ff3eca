"""Strategies and rules of plans: the same rows as the plain ones, and the plans they are meant to give."""

import itertools

import pytest
from pyspark.sql import functions as F

from attachagg.functions import aggs as A
from attachagg.functions.expr import B, R, dims_match
from attachagg.operators import baselines as BL
from attachagg.operators import cube as C
from attachagg.operators.attach import Options, Plan, attach, attach_ranges, offset, reference_attach, transferred
from attachagg.operators.base import Base, Detail
from attachagg.operators.vector_probe import vector_probe
from attachagg.plans import measures as M


@pytest.fixture(scope="module")
def rows(spark):
    data = [(i % 4 if i % 9 else None, i % 6 if i % 13 else None, "xyz"[i % 3], i * i % 17 if i % 5 else None) for i in range(160)]
    return spark.createDataFrame(data, "k int, m int, s string, v int").repartition(3).persist()


def neighbours(d, **options):
    plan = Plan(Base.group_by(d, "k", "m"), options=Options(**options))
    for name, o in (("before", -1), ("after", 1), ("again", -1)):
        plan = plan.attach(d, [A.avg("v").named(name), A.count().named(f"n_{name}")], (R("k") == B("k")) & (R("m") == B("m") + o), name=name)
    return plan


def test_shared_grouping_for_offsets(rows):
    d = Detail(rows)
    one = neighbours(d).to_df()
    M.assert_same_bag(one, neighbours(d, shift=False, self_base=False).to_df())
    M.assert_same_bag(one, neighbours(d, self_base=False).to_df())
    assert "Expand" not in M.plan_text(one) and M.plan_text(one).count("Join") == 0 and M.plan_text(neighbours(d, shift=False).to_df()).count("Join") > 0


def test_shared_grouping_with_conditions_and_foreign_base(spark, rows):
    base = Base(spark.createDataFrame([(1, 2), (1, 2), (None, 1), (7, 7), (2, 0)], "k int, m int"), ("k", "m"))

    def made(shift):
        plan = Plan(base, options=Options(shift=shift))
        for o in (-1, 0, 2):
            plan = plan.attach(rows, [A.sum_("v").named(f"s{o}"), A.count().named(f"n{o}")], (R("k") == B("k")) & (R("m") + 1 == B("m") + o) & (R("s") != "x"))
        return plan.to_df()

    M.assert_same_bag(made(True), made(False))


def test_null_keys_match_nothing_by_plain_equality(rows):
    d = Detail(rows)
    for on in ((R("k") == B("k")), R("k").same(B("k"))):
        got = attach(Base.distinct(d, "k"), d, [A.sum_("v").named("t"), A.count().named("n")], on)
        M.assert_same_bag(got, reference_attach(Base.distinct(d, "k"), d, [A.sum_("v").named("t"), A.count().named("n")], on))


@pytest.mark.parametrize("safe", [True, False])
def test_windows_for_dependent_phases(rows, safe):
    d = Detail(rows)

    def made(**options):
        on = dims_match("k", "s") if safe else (R("k") == B("k")) & (R("s") == B("s"))
        plan = Plan(Base.group_by(d, "k", "s"), options=Options(**options)).attach(d, [A.avg("v").named("mean"), A.max_("v").named("top")], on & (R("v") > 1))
        return plan.attach(d, [A.count().named("above"), A.sum_("v").named("t")], on & (R("v") > B("mean")) & (R("m") != 2)).to_df()

    one = made()
    M.assert_same_bag(one, made(window=False))
    assert "Window" in M.plan_text(one) and "Join" not in M.plan_text(one)


@pytest.mark.parametrize("strategy", ["hash", "probe", "indexed_probe", "join", "multipass", "sorted", "parallel"])
def test_strategies_agree(spark, rows, strategy):
    base = Base(spark.createDataFrame([(1, "x"), (1, "x"), (None, "y"), (3, "z"), (9, "x")], "k int, s string"), ("k", "s"))
    on, aggs = (R("k") == B("k")) & (R("s") == B("s")), [A.sum_("v").named("t"), A.count().named("n"), A.avg("v").named("mean")]
    want = attach(base, rows, aggs, on)
    M.assert_same_bag(want, Plan(base, options=Options(strategy=strategy, pieces=3)).attach(rows, aggs, on).to_df())
    M.assert_same_bag(want, Plan(base, options=Options(strategy=strategy, semi_reduce=True, index_on=("k",))).attach(rows, aggs, on).to_df())
    M.assert_same_bag(want, vector_probe(base, rows, aggs, on))


def test_vector_probe_of_ranges_and_its_limits(spark, rows):
    base = Base(spark.createDataFrame([(0, 5), (3, 9), (20, 30)], "lo int, hi int"), ("lo", "hi"))
    on, aggs = (R("v") >= B("lo")) & (R("v") < B("hi")), [A.count("v").named("n"), A.min_("s").named("first"), A.avg("m").named("mean")]
    M.assert_same_bag(vector_probe(base, rows, aggs, on), attach(base, rows, aggs, on))
    M.assert_same_bag(vector_probe(base, rows.where("false"), aggs, on), attach(base, rows.where("false"), aggs, on))
    with pytest.raises(ValueError, match="too large"):
        vector_probe(base, rows, aggs, on, Options(broadcast_rows=2))
    with pytest.raises(ValueError, match="accumulators"):
        vector_probe(base, rows, [A.median("v")], on)


def test_sorted_streams_and_index_are_in_the_plan(rows):
    d = Detail(rows)
    aggs = [A.count().named("n"), A.sum_("v").named("t")]
    made = attach(Base.distinct(d, "k"), d, aggs, R("k").same(B("k")), strategy="sorted")
    assert "SortAggregate" in M.plan_text(made) and "SortAggregate" in M.plan_text(BL.baseline_groupby_sort(rows, ["k"], aggs))
    M.assert_same_bag(BL.baseline_groupby_sort(rows, ["k"], aggs), BL.baseline_groupby_hash(rows, ["k"], aggs))
    both = (R("k") == B("k")) & (R("m") == B("m"))
    text = M.plan_text(Plan(Base.distinct(d, "k", "m"), options=Options(strategy="indexed_probe", index_on=("k",))).attach(d, aggs, both).to_df())
    assert ">= " in text and "<= " in text


def test_ranges_are_transferred_through_offsets(rows):
    on = (R("k") == B("k")) & (R("m") == B("m") - 1)
    assert offset(B("m") + 2 - 3) == ("m", -1) and offset(B("m") * 2) is None
    assert [c.key() for c in transferred(on, "m", 3, 5)] == [(R("m") >= 2).key(), (R("m") <= 4).key()]
    assert [c.key() for c in transferred(R("m") + 1 == B("m"), "m", 3, 5)] == [(R("m") >= 2).key(), (R("m") <= 4).key()]
    d = Detail(rows)
    phases = [("x", [A.sum_("v").named("t")], on), ("z", [A.count().named("n")], (R("k") == B("k")) & (R("m") == B("m")))]
    ranges = [(0, 1), (2, 3), (4, 5)]
    one, two = (attach_ranges(Base.distinct(d, "k", "m"), d, phases, "m", ranges, transfer=t) for t in (True, False))
    M.assert_same_bag(one, two)
    assert M.copies(d, [p[2] for p in phases], "m", ranges).first()["copies_transferred"] < 3 * rows.count()


def test_conditions_go_below_and_dead_phases_go(rows):
    d = Detail(rows)
    plan = Plan(Base.distinct(d, "k")).attach(d, [A.avg("v").named("mean")], R("k") == B("k"), name="a")
    plan = plan.attach(d, [A.count().named("above")], (R("k") == B("k")) & (R("v") > B("mean")), name="b").attach(d, [A.max_("v").named("top")], R("k") == B("k"), name="c")
    answer = plan.where((B("k") > 0) & (B("above") > 1)).select("k", "above")
    small = answer.push_base_filter().drop_dead_phases()
    assert [p.name for p in small.plan.phases] == ["a", "b"] and len(small.conditions) == 1
    M.assert_same_bag(answer.to_df(), plan.to_df().where("k > 0 and above > 1").select("k", "above"))
    assert [r["k"] for r in plan.select("k").order_by("k").limit(2).to_df().collect()] == [None, 0]
    assert not plan.select("k").drop_dead_phases().plan.phases
    with pytest.raises(ValueError, match="after a limit"):
        plan.limit(1).where(B("k") > 0)


def test_inferred_uniqueness(rows):
    groups = rows.groupBy("k").agg(F.count(F.lit(1)).alias("n"))
    assert Base.inferred(groups, "k").unique and Base.inferred(groups, "k", "n").unique
    assert not Base.inferred(groups, "n").unique and not Base.inferred(rows, "k").unique
    assert Base.inferred(rows.select("k", "s").distinct(), "k", "s").unique


def test_moments_from_finer_levels(rows):
    aggs = [A.covar_samp("v", "m").named("c"), A.corr("v", "m").named("r"), A.any_value("s").named("some")]
    got = {(r["k"], r["s"], r["__gid"]): r for r in Plan(Base.cube(rows, "k", "s")).attach(Detail(rows), aggs[:2], dims_match("k", "s")).to_df().collect()}
    want = {(r["k"], r["s"], r["__gid"]): r for r in C.cube_builtin(rows, ["k", "s"], aggs[:2]).collect()}
    assert got.keys() == want.keys()
    for k, col in itertools.product(want, "cr"):
        assert (got[k][col] is None) == (want[k][col] is None) and (want[k][col] is None or got[k][col] == pytest.approx(want[k][col], abs=1e-9))
    assert attach(Base.distinct(rows, "s"), rows, aggs[2:], R("s") == B("s")).where("some <> s").count() == 0


def test_udaf_with_merge_rolls_up(rows):
    total = A.udaf("v", 0.0, lambda st, v: st + v, float, merge=lambda x, y: x + y).named("t")
    d = Detail(rows)
    got = Plan(Base.cube(d, "k", "s")).attach(d, [total], dims_match("k", "s")).to_df()
    want = Plan(Base.cube(d, "k", "s")).attach(d, [A.sum_("v").named("t")], dims_match("k", "s")).to_df().withColumn("t", F.coalesce(F.col("t"), F.lit(0)).cast("double"))
    M.assert_same_bag(got, want)
    beside = Plan(Base.cube(d, "k", "s")).attach(d, [total, A.count().named("n")], dims_match("k", "s")).to_df()
    assert beside.count() == got.count()


def test_plain_sql_is_recognised_or_left(spark):
    from attachagg.plans.recognise import PlainParser, plain_sql, recognised
    from attachagg.plans.sqlfront import SyntaxProblem

    spark.createDataFrame([(1, "a", 5), (1, "b", 7), (None, "a", 1), (2, None, None)], "k int, s string, v int").createOrReplaceTempView("plain_rows")
    texts = [
        "SELECT k, sum(CASE WHEN s = 'a' THEN v END) AS x, count(*) FILTER (WHERE v > 4) AS n FROM plain_rows GROUP BY k",
        "SELECT k, s, count(v) AS n FROM plain_rows WHERE v > 0 GROUP BY ROLLUP (k, s)",
        "SELECT k, max(CASE WHEN s = 'a' THEN v ELSE NULL END) AS x FROM plain_rows GROUP BY k HAVING count(*) > 1",
    ]
    for text in texts:
        assert sorted(map(repr, recognised(spark, text).collect())) == sorted(map(repr, spark.sql(text).collect())), text
    p = PlainParser(spark, texts[0])
    p.statement()
    assert [v.name for v in p.vars.values()] == ["", "when1", "when2"]
    for text in (
        "SELECT sum(v) AS x FROM plain_rows",
        "SELECT k, sum(CASE WHEN s = 'a' THEN v ELSE 0 END) AS x FROM plain_rows GROUP BY k",
        "SELECT a.k, count(*) AS n FROM plain_rows a JOIN plain_rows b ON a.k = b.k GROUP BY a.k",
    ):
        with pytest.raises(SyntaxProblem):
            recognised(spark, text)
        assert sorted(map(repr, plain_sql(spark, text).collect())) == sorted(map(repr, spark.sql(text).collect()))


def test_run_costs_keeps_the_job_group(spark):
    from attachagg.plans.measures import run_costs

    sc = spark.sparkContext
    sc.setLocalProperty("spark.jobGroup.id", "mine")
    got = run_costs(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count())
    assert sc.getLocalProperty("spark.jobGroup.id") == "mine" and got["shuffle_bytes"] > 0 and got["spill_bytes"] == 0
    sc.setLocalProperty("spark.jobGroup.id", None)


@pytest.mark.parametrize("ran", [False, True])
def test_run_costs_without_forgotten_stages(spark, monkeypatch, ran):
    """Spark forgets skipped stages before others. A stage that ran is missed, never left out of the sums."""
    from attachagg.plans.measures import run_costs

    sc = spark.sparkContext
    kind = sc._jvm.java.lang.Class.forName("org.apache.spark.status.StageDataWrapper")
    asked, gone = type(sc).statusTracker, []

    def forgetful(self):
        store, tracker = sc._jsc.sc().statusStore(), asked(self)
        ids = {s for j in tracker.getJobIdsForGroup(group[0]) for s in tracker.getJobInfo(j).stageIds}
        for s in ids:
            if (store.lastStageAttempt(s).numCompleteTasks() > 0) == ran:
                key = sc._gateway.new_array(sc._gateway.jvm.int, 2)
                key[0], key[1] = s, 0
                store.store().delete(kind, key)
                gone.append(s)
        return tracker

    group, set_group = [], type(sc).setJobGroup
    monkeypatch.setattr(type(sc), "setJobGroup", lambda self, g, *a: (group.append(g), set_group(self, g, *a))[1])
    monkeypatch.setattr(type(sc), "statusTracker", forgetful)
    df = spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count()
    if ran:
        with pytest.raises(RuntimeError):
            run_costs(df)
    else:
        got = run_costs(df)
        assert got["shuffle_bytes"] > 0
    assert gone
