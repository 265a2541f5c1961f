import pytest

from blockbudget.plans.control import Controller, FixedPercent, StepClock, next_percent, next_percent_columns
from blockbudget.plans.queries import QUERIES


@pytest.mark.parametrize(
    "case, expected",
    [
        ((120, 0, 100, 160, 0), (25, "solve")),
        ((60, 0, 100, 160, 0), (62.5, "solve")),
        ((20, 0, 100, 160, 0), (87.5, "solve")),
        ((30, 0, 100, 50, 0), (40, "solve")),
        ((15, 0, 100, 50, 0), (70, "solve")),
        ((7, 0, 100, 50, 0), (86, "solve")),
        ((60, 100, 20, 80, 40), (60, "solve")),
        ((60, 80, 20, 90, 40), (41, "wrong_slope")),
        ((60, 50, 0, 50, 0), (0, "hold")),
        ((60, 90, 100, 90, 100), (100, "hold")),
        ((60, 90, 30, 90, 30), (31, "nudge_up")),
        ((60, 50, 30, 50, 30), (29, "nudge_down")),
        ((10, 100, 0, 95, 50), (100, "solve")),
    ],
)
def test_worked_cases(case, expected):
    p, branch = next_percent(*case)
    assert branch == expected[1] and p == pytest.approx(expected[0])


def test_stays_in_bounds_and_reaches_a_linear_target():
    control = Controller(40.0, p_max=90)
    for _ in range(6):
        p = control.observe(100 - 0.9 * control.now)
        assert 0 <= p <= 90
    assert p == pytest.approx(60 / 0.9)


def test_fixed_percentage_and_clock():
    assert FixedPercent(30).observe(9) == 30
    clock = StepClock()
    with clock.time(0, "score"):
        pass
    with clock.time(0, "render"):
        pass
    assert 0 <= clock.seconds(0, "render") <= clock.seconds(0)


#: target, t0, p0, t1, p1
CASES = [(120, 0, 100, 160, 0), (60, 0, 100, 160, 0), (20, 0, 100, 160, 0), (30, 0, 100, 50, 0), (15, 0, 100, 50, 0), (7, 0, 100, 50, 0), (60, 100, 20, 80, 40), (60, 80, 20, 90, 40), (60, 50, 0, 50, 0), (60, 90, 100, 90, 100), (60, 90, 30, 90, 30), (60, 50, 30, 50, 30), (10, 100, 0, 95, 50), (50, 50, 40, 50, 40), (60, 70, 20, 70, 40)]


@pytest.mark.parametrize("p_max", [100.0, 60.0])
def test_columns_decide_as_the_function(spark, p_max):
    df = spark.createDataFrame([tuple(map(float, c)) for c in CASES], "target double, t0 double, p0 double, t1 double, p1 double")
    p, branch = next_percent_columns(*df, p_max=p_max)
    for got, case in zip(df.select(p, branch).collect(), CASES):
        want = next_percent(*case, p_max=p_max)
        assert got[1] == want[1] and got[0] == pytest.approx(want[0])


READERS = ["a1_next_percent", "a3_bounded_percent", "a8_cost_surface", "a9_assumptions", "b10_choose_by_hash", "b1_plain", "b5_all_reduced", "b7_skip_frames", "b8_stall", "b9_mean_error", "c10_implication", "c12_imbalance"]


@pytest.mark.parametrize("name", READERS)
def test_reads_its_table_whatever_ran_before(spark, small, name):
    QUERIES["v5_skip"](spark, small).count()
    plan = QUERIES[name](spark, small)._jdf.queryExecution().executedPlan().toString()
    assert "FileScan parquet" in plan and "events.parquet" in plan and "InMemoryTableScan" not in plan
