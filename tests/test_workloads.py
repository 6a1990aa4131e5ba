import os

import pytest

from coupled_spark import workloads
from coupled_spark.model import CoupledProblem
from coupled_spark.plans.cost import timed
from coupled_spark.sources import ingest
from coupled_spark.sources.random_source import RandomTensorSource
from coupled_spark.sources.store import load_tensor, save_bucketed, save_tensor
from coupled_spark.sources.synth import random_problem

DATA = "/root/testdata/sf0.001"


def test_sweeps_run(spark):
    records = workloads.sweep_length(spark, (60,)) + workloads.sweep_gram(spark, 100, 3)
    assert {r.method for r in records if r.status == "ok"} == {"reuse", "block_sgd", "gradient_opt", "native", "per_partition", "per_row", "self_join"}


@pytest.mark.skipif(not os.path.isdir(DATA), reason="test tables are not here")
def test_competitors_run_in_every_sweep(spark):
    three = {"reuse", "block_sgd", "gradient_opt"}
    for records in (workloads.sweep_density(spark, DATA, (10,)), workloads.sweep_rank(spark, DATA, (2,))):
        assert {r.method for r in records if r.status == "ok"} == three
    by = {(r.method, r.size): r.status for r in workloads.sweep_order(spark, DATA, (3, 5))}
    assert by["block_sgd", 3] == "ok" and by["block_sgd", 5].startswith("refused") and by["reuse", 5] == "ok"


def test_all_sweeps_take_machines(monkeypatch):
    for name in [n for n in vars(workloads) if n.startswith("sweep_")]:
        monkeypatch.setattr(workloads, name, lambda *a, name=name: [name])
    assert "sweep_machines" in workloads.all_sweeps(None, DATA)


@pytest.mark.skipif(not os.path.isdir(DATA), reason="test tables are not here")
def test_machines_end_well():
    assert [(r.size, r.status) for r in workloads.sweep_machines(DATA, (1,))] == [(1, "ok")]


def test_out_of_memory_and_refusals_are_recorded(spark):
    problem = random_problem(spark, 50, 100, order=4)
    run = workloads.methods(CoupledProblem(problem.tensor, problem.sides), 2)
    problem.sides = {"m0": [ingest.SideMatrix(spark.createDataFrame([(0, 0, 1.0)], "i long, j long, val double"), 1)]}
    assert workloads.timed("w", "block_sgd", 4, workloads.methods(problem, 2)["block_sgd"]).status.startswith("refused")
    assert run


def test_time_and_memory_that_run_out_are_statuses(spark):
    import time

    def endless():
        while True:
            spark.range(1 << 40).selectExpr("sum(id % 7)").collect()

    began = time.perf_counter()
    assert timed("w", "endless", 1, endless, 2.0, spark).status == "o.o.t." and time.perf_counter() - began < 60

    def full():
        raise RuntimeError("java.lang.OutOfMemoryError: Java heap space")

    def broken():
        raise RuntimeError("something else")

    assert timed("w", "full", 1, full).status == "o.o.m." and timed("w", "fine", 1, lambda: 3, 60, spark).rows == 3
    with pytest.raises(RuntimeError, match="something else"):
        timed("w", "broken", 1, broken)


def test_tensor_stores(spark, tmp_path):
    t = random_problem(spark, 40, 200).tensor
    save_tensor(t, str(tmp_path / "t"), partition_by="m2")
    back = load_tensor(spark, str(tmp_path / "t"), t.modes)
    assert back.df.exceptAll(t.df.select(*back.df.columns)).count() == 0 and back.nnz() == t.nnz()
    save_bucketed(t, "bucketed_cells", "m0", 4)
    plan = spark.table("bucketed_cells").groupBy("m0").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    spark.sql("DROP TABLE bucketed_cells")


def test_coordinate_text_and_random_source(spark, tmp_path):
    (tmp_path / "cells.txt").write_text("1 1 2 0.5\n\n 3 1\t1 2\n1 1 2 1.5\n")
    t = ingest.read_coordinate_text(spark, str(tmp_path / "cells.txt"), ("a", "b", "c"), one_based=True)
    assert {tuple(r) for r in t.df.collect()} == {(0, 0, 1, 2.0), (2, 0, 0, 2.0)}
    spark.dataSource.register(RandomTensorSource)
    df = spark.read.format("random_tensor").option("length", "10").option("nnz", "1001").option("order", "4").option("parts", "3").load()
    assert df.count() == 1001 and df.columns == ["m0", "m1", "m2", "m3", "val"]
    again = spark.read.format("random_tensor").option("length", "10").option("nnz", "1001").option("order", "4").option("parts", "3").load()
    assert df.exceptAll(again).count() == 0


def test_dictionary_numbers_are_dense(spark):
    df = spark.createDataFrame([(w,) for w in "pear apple fig apple kiwi plum".split()], "w string")
    small = {tuple(r) for r in ingest.dictionary(df, "w").collect()}
    assert {tuple(r) for r in ingest.dictionary_at_scale(df, "w").select("idx", "key").collect()} == small
    assert sorted(small)[0] == (0, "apple")
    with pytest.raises(ValueError):
        workloads.start(random_problem(spark, 10), 2, init="none")
