from decimal import Decimal
from fractions import Fraction

import pytest

from sharecube.functions import codes
from sharecube.functions.udfs import register
from sharecube.operators import cuboids, explore, metrics, prune, shares
from sharecube.operators.cube import percentage_cube
from sharecube.operators.reference import brute_force
from sharecube.plans import sql
from sharecube.plans.model import CubeSpec, ShareSpec, Threshold
from sharecube.plans.validate import ShareSpecError

SALES = [("CA", "Q1", 73), ("CA", "Q2", 63), ("TX", "Q1", 55), ("TX", "Q2", 35)]
DIMS = ("state", "quarter")
METHODS = [
    {"method": "groupby", "total_source": "indv"}, {"method": "groupby", "total_source": "fact"}, {"method": "groupby", "total_source": "auto"},
    {"method": "window", "dedup": "distinct"}, {"method": "window", "dedup": "row_number"}, {"method": "aggwindow"},
]


@pytest.fixture(scope="module")
def sales(spark):
    return spark.createDataFrame([(s, q, Decimal(a)) for s, q, a in SALES], "state string, quarter string, amt decimal(10,0)")


@pytest.fixture(scope="module")
def odd(spark):
    rows = [("x", None, 1, 3), (None, "u", 2, -2), (None, "u", 1, None), ("x", "u", 1, 5), ("ALL", "v", 2, -5), ("ALL", "v", 3, 5), ("y", "w", 3, None), ("x", None, 1, 3)]
    return spark.createDataFrame(rows, "k string, r string, t int, a int")


def table(df):
    return {(r["g_code"], r["l_code"], tuple(r[n] for n in df.columns[4:-4]), r["pct"]) for r in df.collect()}


@pytest.mark.parametrize("options", METHODS)
def test_shares_of_the_running_example(sales, options):
    got = {(r["quarter"], r["state"]): r["pct"] for r in shares.share(sales, "amt", ["quarter"], ["state"], **options).collect()}
    want = {("Q1", "CA"): Fraction(73, 128), ("Q1", "TX"): Fraction(55, 128), ("Q2", "CA"): Fraction(63, 98), ("Q2", "TX"): Fraction(35, 98)}
    assert got == {k: float(v) for k, v in want.items()}


@pytest.mark.parametrize("options", METHODS)
@pytest.mark.parametrize("total", [[], ["k"], ["k", "t"]])
def test_methods_agree_on_odd_rows(odd, options, total):
    first = shares.share(odd, "a", total, ["r"], **METHODS[0])
    other = shares.share(odd, "a", total, ["r"], **options)
    assert metrics.same_rows(first, other).first()[0] == 0
    assert first.columns == other.columns


@pytest.mark.parametrize("plan", ["lattice", "lattice_window", "per_pair", "window"])
def test_cube_of_the_running_example(sales, plan):
    cube = percentage_cube(sales, DIMS, "amt", plan=plan)
    rows = cube.collect()
    assert len(rows) == 16 and sum(r["g_code"] == 3 for r in rows) == 12
    last = next(r["pct"] for r in rows if (r["g_code"], r["l_code"], r["state"], r["quarter"]) == (3, 0, "TX", "Q2"))
    assert last == 35 / 226 and round(100 * last) == 15
    assert metrics.sum_to_one(cube, DIMS).first()["violations"] == 0


def test_ordinary_cube_has_nine_cells(sales):
    for source in ("base", "fact", "ancestor"):
        cells = cuboids.build(sales, CubeSpec(DIMS, "amt"), source)
        assert cells.count() == 9
        assert {r["code"]: r["cnt"] for r in cells.groupBy("code").sum("cnt").withColumnRenamed("sum(cnt)", "cnt").collect()} == {c: 4 for c in range(4)}


@pytest.mark.parametrize("plan", ["lattice", "lattice_window", "per_pair", "window"])
def test_cube_against_loops(odd, plan):
    dims = ["k", "r", "t"]
    want = brute_force([r.asDict() for r in odd.collect()], dims, "a")
    assert table(percentage_cube(odd, dims, "a", plan=plan)) == want


@pytest.mark.parametrize("least, rows", [(0, 16), (1, 16), (2, 8), (3, 8), (4, 0), (9, 0)])
@pytest.mark.parametrize("options", [{}, {"pruning": "cascaded"}, {"pruning": "cascaded", "cascade": "per_set"}, {"pruning": "cascaded", "parents": "one"}])
def test_thresholds_of_the_running_example(sales, least, rows, options):
    assert percentage_cube(sales, DIMS, "amt", threshold=Threshold(min_rows=least), **options).count() == rows


def test_pruned_cubes_agree(odd):
    dims = ["k", "r", "t"]
    for least in (0, 1, 2, 3):
        want = brute_force([r.asDict() for r in odd.collect()], dims, "a", least)
        for options in ({}, {"pruning": "cascaded"}, {"pruning": "cascaded", "cascade": "per_set"}):
            assert table(percentage_cube(odd, dims, "a", threshold=Threshold(min_rows=least), **options)) == want


def test_grand_total_can_be_left_out(sales):
    assert percentage_cube(sales, DIMS, "amt", threshold=Threshold(min_rows=1), include_grand_total=False).count() == 8


def test_a_dead_dimension_is_not_counted_again(spark):
    rows = [(f"rare{i}", i % 2, i // 2 % 2, 1) for i in range(40)]
    df = spark.createDataFrame(rows, "a string, b int, c int, m int")
    found = prune.run_per_level(df, CubeSpec(("a", "b", "c"), "m"), Threshold(min_rows=5))
    assert set(found.alive) == {0, 2, 4, 6} and found.counted == 5
    assert set(prune.run_per_set(df, CubeSpec(("a", "b", "c"), "m"), Threshold(min_rows=5)).alive) == set(found.alive)


def test_negative_amounts_do_not_cascade(odd):
    with pytest.raises(ShareSpecError):
        percentage_cube(odd, ["k", "r"], "a", threshold=Threshold(min_amount=1.0), pruning="cascaded")


def test_empty_facts(sales):
    none = sales.where("false")
    assert percentage_cube(none, DIMS, "amt").count() == 0
    assert percentage_cube(none, DIMS, "amt", threshold=Threshold(fraction=0.1), pruning="cascaded").count() == 0
    assert shares.share(none, "amt", [], ["state"]).count() == 0


def test_one_dimension(sales):
    assert {(r["state"], r["pct"]) for r in percentage_cube(sales, ["state"], "amt").collect()} == {("CA", 136 / 226), ("TX", 90 / 226)}


def test_several_shares_at_once(sales):
    from pyspark.sql import functions as F

    specs = [ShareSpec("amt", ("state",), ("quarter",), "a"), ShareSpec("amt", (), ("state",), "b")]
    rows = shares.share_many(sales, specs, DIMS, {"n": F.count(F.lit(1))}).collect()
    assert {(r["state"], r["quarter"], r["n"], r["a"], r["b"]) for r in rows} == {
        ("CA", "Q1", 1, 73 / 136, 136 / 226), ("CA", "Q2", 1, 63 / 136, 136 / 226), ("TX", "Q1", 1, 55 / 90, 90 / 226), ("TX", "Q2", 1, 35 / 90, 90 / 226),
    }


def test_plans_are_the_ones_meant(spark):
    from sharecube.sources.fact import table as read

    line = read(spark, "/root/testdata/sf0.001", "lineitem")
    total = shares.share(line, "l_quantity", [], ["l_returnflag"])
    assert metrics.plan_counts(total)["window"] == 0
    narrow = shares.share(line, "l_quantity", ["l_returnflag"], ["l_linestatus"], method="aggwindow")
    text = narrow._jdf.queryExecution().executedPlan().toString()
    assert metrics.plan_counts(narrow)["scan"] == 1 and "l_extendedprice" not in text


def scans(make):
    """How many times jobs that ``make`` starts, and its result, read the given table."""
    import pyspark.sql.readwriter as rw

    plans = []
    save = rw.DataFrameWriter.parquet

    def noted(self, path, *args, **kwargs):
        plans.append(self._df._jdf.queryExecution().executedPlan().toString())
        return save(self, path, *args, **kwargs)

    rw.DataFrameWriter.parquet = noted
    try:
        out = make()
        plans.append(out._jdf.queryExecution().executedPlan().toString())
    finally:
        rw.DataFrameWriter.parquet = save
    return sum(p.count("lineitem.parquet") for p in plans)


def test_facts_are_scanned_as_often_as_meant(spark):
    from sharecube.sources.fact import table as read

    line = read(spark, "/root/testdata/sf0.001", "lineitem")
    dims = ("l_returnflag", "l_linestatus", "l_linenumber")
    some = Threshold(fraction=0.06)
    assert scans(lambda: percentage_cube(line, dims, "l_quantity", threshold=some)) == 1
    assert scans(lambda: percentage_cube(line, dims, "l_quantity", plan="per_pair")) == 7
    assert scans(lambda: percentage_cube(line, dims, "l_quantity", threshold=some, pruning="cascaded")) == 1
    found = prune.run_per_set(line, CubeSpec(dims, "l_quantity"), some)
    assert set(found.parts) == set(range(1, 8)) and found.base is None
    # the grand total, seven parts, and wholes 1 and 2, which no parts precede
    first = scans(lambda: prune.run_per_set(line, CubeSpec(dims, "l_quantity"), some).wholes)
    assert first == 1 + 7 + sum(c in (1, 2, 4) for c in range(7))


@pytest.mark.parametrize("options", [{"plan": "window"}, {"plan": "per_pair", "source": "ancestor"}])
def test_baselines_scan_the_facts_once(spark, odd, options):
    from sharecube.sources.fact import table as read

    line = read(spark, "/root/testdata/sf0.001", "lineitem")
    assert scans(lambda: percentage_cube(line, ("l_returnflag", "l_linestatus", "l_linenumber"), "l_quantity", **options)) == 1
    dims = ["k", "r", "t"]
    want = brute_force([r.asDict() for r in odd.collect()], dims, "a")
    assert table(percentage_cube(odd, dims, "a", **options)) == want
    some = Threshold(min_rows=2)
    assert metrics.same_rows(percentage_cube(odd, dims, "a", threshold=some), percentage_cube(odd, dims, "a", threshold=some, **options)).first()[0] == 0


def test_only_some_cuboids_roll_up_from_the_finest(odd):
    some = {"pairs": [(1, 0), (3, 1)], "plan": "per_pair"}
    first = percentage_cube(odd, ["k", "r", "t"], "a", **some)
    assert metrics.same_rows(first, percentage_cube(odd, ["k", "r", "t"], "a", source="ancestor", **some)).first()[0] == 0


def test_results_can_be_tables(sales, tmp_path):
    place = str(tmp_path / "share")
    kept = shares.share(sales, "amt", ["state"], ["quarter"], materialize="table", path=place)
    assert metrics.same_rows(kept, shares.share(sales, "amt", ["state"], ["quarter"])).first()[0] == 0
    assert place in kept._jdf.queryExecution().executedPlan().toString().replace("...", place)


def test_hints_choose_the_join(odd):
    for hint, join in (("broadcast", "BroadcastHashJoin"), ("merge", "SortMergeJoin"), ("shuffle_hash", "ShuffledHashJoin"), ("nested_loop", "BroadcastNestedLoopJoin")):
        hinted = shares.share(odd, "a", ["k"], ["r"], join_hint=hint)
        assert join in hinted._jdf.queryExecution().executedPlan().toString()
        assert metrics.same_rows(hinted, shares.share(odd, "a", ["k"], ["r"])).first()[0] == 0


def test_work_is_counted(sales):
    done = metrics.work(shares.share(sales, "amt", ["state"], ["quarter"]))
    assert done["jobs"] >= 1 and done["stages"] >= 1 and done["shuffle_mb"] > 0


def test_exploring(sales, spark):
    cube = percentage_cube(sales, DIMS, "amt")
    assert explore.slice(cube, DIMS, "state", "CA").count() == 7
    assert explore.drill_down(cube, DIMS, 1, "quarter").count() == 4
    assert explore.roll_up(cube, DIMS, 1, "state").count() == 2
    assert [s["label"] for s in explore.pie(cube, DIMS, [], ["state"]).first()["slices"]] == ["CA", "TX"]
    assert explore.top_k(cube, DIMS, 1).where("l_code = 0 and g_code = 3").first()["pct"] == 73 / 226
    assert explore.manual_ratio(cuboids.build(sales, CubeSpec(DIMS, "amt")), DIMS, {"state": "CA"}, {}).first()["pct"] == 136 / 226
    shown = percentage_cube(sales, DIMS, "amt", display=True).where("g_code = 1").collect()
    assert {r["quarter"] for r in shown} == {"ALL"}
    assert {r["pct"] for r in explore.at_least(cube, 0.6).collect()} == {r["pct"] for r in cube.collect() if r["pct"] >= 0.6}


def test_front_end_runs(sales, spark):
    sales.createOrReplaceTempView("front_sales")
    one = sql.run(spark, "SELECT quarter, state, pct(amt TOTAL BY quarter BREAKDOWN BY state) FROM front_sales GROUP BY quarter, state ORDER BY quarter, state")
    assert [round(100 * r["pct"]) for r in one.collect()] == [57, 43, 64, 36]
    assert sql.run(spark, "SELECT state, quarter, pct(amt) FROM front_sales GROUP BY state, quarter WITH PERCENTAGE CUBE THRESHOLD 2 ROWS").count() == 8
    with pytest.raises(ShareSpecError):
        sql.run(spark, "SELECT state, pct(amt BREAKDOWN BY state) FROM front_sales")
    with pytest.raises(ShareSpecError):
        sql.run(spark, "SELECT state, pct(amt BREAKDOWN BY state) FROM front_sales GROUP BY state WITH PERCENTAGE CUBE")


def test_user_functions(spark):
    register(spark)
    rows = spark.sql("SELECT l_code FROM proper_subsets(6)").collect()
    assert {r[0] for r in rows} == {0, 2, 4}
    assert [spark.sql(f"SELECT parent_code({c})").first()[0] for c in range(8)] == [codes.parent(c) for c in range(8)]
