import pytest

from ccengine.measures import experiments
from ccengine.sources.builders import GRAPHS
from tests.helpers import SMALL


@pytest.fixture(scope="module")
def edges(spark):
    return GRAPHS["copurchase"].edges(spark, SMALL).cache()


def test_traffic_falls_in_the_reported_order(edges):
    sent = {}
    for row in experiments.traffic(edges, 6):
        sent[row["variant"]] = sent.get(row["variant"], 0) + row["sent"]
    assert sent["original"] <= sent["balance_no_exclude"] < sent["no_balance_no_exclude"]


def test_memory_falls_in_the_reported_order(edges):
    most = {}
    for row in experiments.memory(edges, 6):
        most[row["variant"]] = max(most.get(row["variant"], 0), row["held"])
    assert most["original"] < most["no_balance_no_discard"]


def test_theory(edges):
    for row in experiments.theory_check(edges, (2, 8)):
        assert row["balanced_edges"] <= min(row["balanced_bound"], row["star_edges"])


def test_load_balance_and_algorithms(spark, edges):
    assert {r["variant"] for r in experiments.load_balance(edges, 4)} == set(experiments.LOAD)
    assert len({(r["vertices"], r["components"]) for r in experiments.algorithms(edges)}) == 1
    assert any("slope" in r for r in experiments.data_scalability(spark, (6, 8), 2, ()))
