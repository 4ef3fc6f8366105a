import pytest

from sharecube.functions import codes
from sharecube.plans import sql
from sharecube.plans.model import CubeSpec, ShareSpec, Threshold
from sharecube.plans.validate import ShareSpecError, check_cube, check_share


def test_codes_of_three_dimensions():
    assert [codes.parent(c) for c in range(8)] == [0, 0, 0, 1, 0, 1, 2, 3]
    assert codes.encode(("a", "b", "c"), ("c", "a")) == 5
    assert codes.decode(6, ("a", "b", "c")) == ("b", "c")


@pytest.mark.parametrize("d, pairs", list(enumerate((1, 5, 19, 65, 211, 665), 1)))
def test_pairs_are_counted_and_different(d, pairs):
    found = list(codes.enumerate_pairs(d))
    assert len(found) == len(set(found)) == codes.pairs_in_cube(d) == pairs
    assert all(l != g and codes.is_subset(l, g) and g for g, l in found)
    assert sum(codes.pairs_in_cuboid(g.bit_count()) for g in range(1, 1 << d)) == pairs


@pytest.mark.parametrize(
    "spec, group_by, rule",
    [
        (ShareSpec("a", ("x",), ("y",)), (), "MISSING_GROUP_BY"),
        (ShareSpec("a", ("x",), ()), ("x",), "MISSING_BREAKDOWN"),
        (ShareSpec("a", ("x",), ("x",)), ("x", "y"), "OVERLAPPING_KEYS"),
        (ShareSpec("a", ("x",), ("z",)), ("x", "y"), "KEY_NOT_GROUPED"),
    ],
)
def test_rules_of_a_share(spec, group_by, rule):
    with pytest.raises(ShareSpecError) as found:
        check_share(spec, group_by)
    assert found.value.rule == rule


def test_rules_of_a_cube():
    with pytest.raises(ShareSpecError):
        check_cube(CubeSpec((), "a"))
    with pytest.raises(ShareSpecError):
        check_cube(CubeSpec(("x", "x"), "a"))
    with pytest.raises(ShareSpecError):
        check_cube(CubeSpec(tuple(f"d{i}" for i in range(13)), "a"))


def test_front_end_parses_what_it_should():
    q = sql.parse("SELECT q, s, pct(coalesce(a, 0) TOTAL BY q BREAKDOWN BY s) AS p FROM (SELECT * FROM f WHERE t = 'GROUP BY') x WHERE a > 1 GROUP BY q, `s` HAVING p > 0 ORDER BY q DESC LIMIT 3")
    assert (q.group_by, q.limit, q.having, q.cube) == (["q", "s"], 3, "p > 0", False)
    spec, keyed = sql.share_call(*q.items[2])
    assert spec == ShareSpec("coalesce(a, 0)", ("q",), ("s",), "p") and keyed
    cube = sql.parse("SELECT x, y, pct(a) FROM f GROUP BY x, y WITH PERCENTAGE CUBE THRESHOLD 10 PERCENT PRUNE CASCADE")
    assert cube.cube and cube.threshold == Threshold(fraction=0.1) and cube.pruning == "cascaded"
    assert sql.share_call("sum(a)", None) is None
    with pytest.raises(ShareSpecError):
        sql.share_call("1 + pct(a BREAKDOWN BY x)", None)
    with pytest.raises(ShareSpecError):
        sql.parse("SELECT pct(a BREAKDOWN BY x) FROM f JOIN g GROUP BY x", strict=True)


@pytest.mark.parametrize("name", ["codes_table", "pairs_enumeration", "udtf_subsets"])
def test_codes_come_from_the_line_items(spark, tmp_path, name):
    from sharecube import workloads

    line = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet")
    found = []
    for n in (1, 500):
        line.limit(n).coalesce(1).write.parquet(f"{tmp_path}/{n}/lineitem.parquet")
        found.append(workloads.QUERIES[name](spark, f"{tmp_path}/{n}").toPandas())
        assert any("lineitem" in f for f in workloads.QUERIES[name](spark, f"{tmp_path}/{n}").inputFiles())
    few, many = found
    assert len(few) == len(many) and few["n_cells"].sum() < many["n_cells"].sum()
