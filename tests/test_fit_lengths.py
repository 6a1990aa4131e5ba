import os

import pytest

import __spark_entry__ as entry
from coupled_spark.queries import surface

DATA = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(DATA), reason="test tables are not here")


def test_fit_takes_five_sweeps(spark):
    losses = [r.loss for r in entry.queries()["q37_als_fit_history"](spark, DATA).orderBy("iter").collect()]
    assert len(losses) == 6 and losses == sorted(losses, reverse=True)


def test_block_descent_shows_the_loss_of_each_epoch(spark):
    losses = [r.loss for r in entry.queries()["q51_block_sgd"](spark, DATA).orderBy("epoch").collect()]
    assert len(losses) == 5 and losses[-1] < losses[0]


class Asked(Exception):
    pass


@pytest.mark.parametrize("name", ["q_disc_publications", "q_disc_ratings", "q_disc_reviews", "q_temporal_profile", "q_extra_events", "q_extra_docs", "q_extra_convs", "q_extra_pages", "q_extra_embed"])
def test_end_to_end_fits_take_five_sweeps(spark, monkeypatch, name):
    def record(problem, rank, max_iter=10, **_):
        raise Asked(max_iter)

    monkeypatch.setattr(surface, "coupled_als", record)
    with pytest.raises(Asked) as asked:
        entry.queries()[name](spark, DATA)
    assert asked.value.args == (5,)
