import numpy as np
from helpers import factor_of

from coupled_spark.model import SideMatrix
from coupled_spark.operators import discover
from coupled_spark.operators.als import coupled_als
from coupled_spark.plans import cost
from coupled_spark.sources.synth import planted

LENGTHS = {"customer": 1500, "part": 2000, "month": 83}


def test_worked_costs():
    args = (59_995, 1_500, LENGTHS, 25, "customer", 10)
    assert cost.flops_order("sparse_first", *args) == 1_529_900
    assert cost.flops_order("dense_first", *args) == 34_434_900
    assert cost.flops_mttkrp("reuse", 3, 59_995, 10) == 1_799_850
    assert cost.flops_mttkrp("independent", 3, 59_995, 10) == 2_399_800
    assert cost.intermediate_values("reuse", 3, 59_995, 10) == 599_950
    assert cost.intermediate_values("independent", 3, 59_995, 10) == 1_199_900
    assert cost.intermediate_values("naive", 3, 59_995, 10, LENGTHS, "customer") == 1_660_000
    assert (cost.gram_emitted("per_row", 1500, 10, 4), cost.gram_emitted("per_partition", 1500, 10, 4)) == (37_500, 100)
    assert cost.comm_block_sgd(4, 3, 2000, 10) == 240_000


def test_costs_move_the_right_way():
    ratios = [cost.flops_mttkrp("reuse", n, 100, 5) / cost.flops_mttkrp("independent", n, 100, 5) for n in (3, 4, 5, 6)]
    assert ratios[0] == 0.75 and ratios == sorted(ratios, reverse=True) and ratios[-1] > 0.5
    assert cost.comm_block_sgd(40, 6, 10, 10) > cost.comm_block_sgd(40, 5, 10, 10)


def test_run_records():
    r = [cost.RunRecord("w", "reuse", m, s, "ok") for m, s in ((1, 8.0), (2, 4.0), (4, 2.5))]
    assert cost.speedup(r)[-1] == (4, 3.2, 0.8)
    assert cost.reach([*r, cost.RunRecord("w", "reuse", 9, 1, "o.o.m.")]) == {"reuse": 4}
    assert cost.timed("w", "x", 1, lambda: (_ for _ in ()).throw(MemoryError())).status == "o.o.m."
    assert cost.speed_ratio(r[0], r[2]) == 3.2


def test_measured_rows(spark):
    df, seen = cost.measured_rows(spark.range(17), "rows")
    df.write.format("noop").mode("overwrite").save()
    assert seen.get["rows"] == 17


def test_general_entries_are_left_out(spark):
    a = np.zeros((100, 5))
    a[7] = 9.0  # high in every column
    for r in range(5):
        a[10 * r : 10 * r + 3, r] = 5.0
    top = discover.top_entries(factor_of(spark, a), 3, max_presence=0.8, present_at=5).collect()
    assert 7 not in {r.idx for r in top} and len(top) == 15
    assert {r.idx for r in top if r.concept == 2} == {20, 21, 22}


def test_planted_summer_spike_and_links(spark):
    problem, _ = planted(spark, (15, 12, 24), 2, {0: 6}, seasonal=True)
    fit = coupled_als(problem, 2, max_iter=10, init="random", seed=2, tol=1e-12)
    peaks = sorted(r.peak_to_mean for r in discover.seasonality(discover.temporal_profile(fit.factors.tensor["m2"])).collect())
    assert peaks[1] > 2 * peaks[0] and peaks[0] < 1.5
    users = np.zeros((10, 1))
    users[:4, 0] = 1
    links = SideMatrix(spark.createDataFrame([(0, 1, 1.0), (1, 0, 1.0), (2, 3, 1.0), (3, 2, 1.0)], "i long, j long, val double"), 10)
    row = discover.linked_share(factor_of(spark, users), links, k=4).first()
    assert (row.pairs, row.linked) == (6, 2)


def test_signs_of_columns_do_not_matter(spark):
    a = np.array([[0.1, 3.0], [0.5, 1.0], [0.9, 2.0]])
    plain, turned = factor_of(spark, a), factor_of(spark, a * np.array([-1.0, 1.0]))
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows(discover.ranked(plain, 2)) == rows(discover.ranked(turned, 2))
    assert rows(discover.temporal_profile(plain)) == rows(discover.temporal_profile(turned))
