import datetime as dt

import pytest

from graphfold import workloads
from graphfold.functions import bounds

TABLED = ("miss_bound", "poisson_binomial_tail", "rounds_needed", "support_drop_bound", "synthetic_profile", "theta_schedule", "w6_lo_sup_schedule")


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("sf"))
    e = [(g * 100 + k, dt.datetime(2024, 1, 1), g, "ab"[k % 2] if g else "c", 1.0, "") for g in range(3) for k in range(5 * g + 1)]
    spark.createDataFrame(e, "event_id long, ts timestamp, user_id long, event_type string, value double, props string").write.parquet(f"{d}/events.parquet")
    spark.createDataFrame([(k, k % 2) for k in range(20)], "o_orderkey long, o_custkey long").write.parquet(f"{d}/orders.parquet")
    return d


@pytest.mark.parametrize("name", TABLED)
def test_reads_a_given_table(spark, tables, name):
    df = workloads.queries()[name](spark, tables)
    assert df.inputFiles() and df.count()


def test_bounds_of_the_sizes(spark, tables):
    q = workloads.queries()
    for r in q["miss_bound"](spark, tables).collect() + q["theta_schedule"](spark, tables).collect() + q["w6_lo_sup_schedule"](spark, tables).collect():
        want = bounds.miss_bound(r["s"], r["lo_sup"], 0.8)
        assert r["miss"] == pytest.approx(want, abs=1e-6)
        if "rounds" in r and want <= 0.999:
            assert r["rounds"] == bounds.rounds_needed(0.05, want)
    assert {r["s"] for r in q["miss_bound"](spark, tables).collect()} == {6, 11}  # a graph of one vertex has no lower count
    for r in q["rounds_needed"](spark, tables).collect():
        assert r["rounds"] == bounds.rounds_needed(r["eps"], r["miss"])
    assert {tuple(r) for r in q["poisson_binomial_tail"](spark, tables).where("gid = 1").collect()} == {(1, 0, 0.25), (1, 1, 0.75), (1, 2, 1.0)}
    assert q["synthetic_profile"](spark, tables).select("n", "min_v", "max_v", "max_l").first() == (3, 1, 11, 2)
