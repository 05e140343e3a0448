import numpy as np
import pytest
from pyspark.sql import functions as F

from ccengine import CCConf, connected_components
from ccengine.measures import runs, theory
from ccengine.operators.balance import rebalanced_forest
from ccengine.operators.baselines import BASELINES
from ccengine.plans.conf import VARIANTS
from ccengine.sources.model import canonical_edges
from tests.helpers import closure

LONGEST = (1 << 63) - 1


def frame(spark, pairs):
    return spark.createDataFrame(list(pairs), "a bigint, b bigint")


def labels(df):
    return {r.vertex: r.component for r in df.collect()}


@pytest.fixture(scope="module")
def tangled(spark):
    rng = np.random.default_rng(3)
    pairs = [(int(a), int(b)) for a, b in zip(rng.integers(0, 400, 330), rng.integers(0, 400, 330))]
    return frame(spark, pairs), closure(pairs)


@pytest.mark.parametrize("pairs", [
    [], [(1, 2)], [(5, 5)], [(1, 2), (2, 1), (1, 2)], [(-3, 7), (7, LONGEST), (-LONGEST, 0)], [(1, 2), (3, 4), (2, 3), (9, 9)], [(i, i + 1) for i in range(120)], [(0, i) for i in range(1, 200)], [(999, i) for i in range(200)],
])
def test_small_graphs(spark, pairs):
    assert labels(connected_components(frame(spark, pairs), conf=CCConf(rho=3)).components) == closure(pairs)


@pytest.mark.parametrize("rebalance", ["every", "initial", "never"])
def test_one_owner(spark, tangled, rebalance):
    edges, want = tangled
    assert labels(connected_components(edges, conf=CCConf(rho=1, rebalance=rebalance)).components) == want


@pytest.mark.parametrize("name", ["original", "no_balance", "balance_initial", "no_balance_no_exclude", "no_balance_no_discard", "balance_no_discard", "pre_none", "small_chunks", "terminate_compare", "resend_any", "rho_1", "color_portable"])
def test_variants_agree(spark, tangled, name):
    edges, want = tangled
    assert labels(connected_components(edges, conf=CCConf(**({"rho": 4} | VARIANTS[name]))).components) == want


@pytest.mark.parametrize("name", BASELINES)
def test_baselines_agree(spark, tangled, name):
    edges, want = tangled
    assert labels(BASELINES[name](edges)) == want


def test_owners_are_chosen_by_size(spark, tangled):
    edges, want = tangled
    one = connected_components(edges)
    many = connected_components(edges, conf=CCConf(rows_per_owner=60))
    assert one.rho == 1 and one.rounds == 0 and many.rho > 2
    assert labels(one.components) == labels(many.components) == want


def test_isolated_vertices_and_nulls(spark):
    edges = spark.createDataFrame([(1, 2), (None, 3), (4, None)], "a bigint, b bigint")
    vertices = spark.createDataFrame([(1,), (7,), (7,), (None,)], "v int")
    assert labels(connected_components(edges, vertices, CCConf(rho=2)).components) == {1: 1, 2: 1, 7: 7}
    with pytest.raises(Exception):
        canonical_edges(edges, nulls="error").collect()
    with pytest.raises(TypeError):
        canonical_edges(spark.createDataFrame([("x", "y")], "a string, b string"))


def test_settings_are_checked():
    for bad in ({"kernel": "x"}, {"rho": 0}, {"chunk_rows": 0}, {"termination": "never"}):
        with pytest.raises(ValueError):
            CCConf(**bad)


def test_rounds_are_bounded(spark):
    with pytest.raises(RuntimeError):
        connected_components(frame(spark, [(i, i + 1) for i in range(200)]), conf=CCConf(rho=8, max_rounds=1))


def test_measures_move_as_reported(spark, tangled):
    edges, _ = tangled
    got = {name: connected_components(edges, conf=CCConf(**({"rho": 8} | VARIANTS[name]))).metrics.cache() for name in ("no_balance_no_exclude", "balance_no_exclude", "original", "no_balance_no_discard")}
    sent = {k: m.agg(F.sum("sent")).first()[0] for k, m in got.items()}
    assert sent["original"] <= sent["balance_no_exclude"] < sent["no_balance_no_exclude"]
    outer = {k: m.where("round > 0").agg(F.max("outer_edges")).first()[0] for k, m in got.items()}
    assert outer["original"] < outer["no_balance_no_discard"]
    m = got["original"]
    assert runs.rounds(m).where("round > 0").orderBy(F.desc("round")).first()["changed"] == 0
    assert runs.imbalance(m).count() == m.select("round").distinct().count()
    assert runs.reduction(got["no_balance_no_exclude"], m).where("factor >= 1").count() > 0
    assert all(0 <= r.idle <= 1 for r in runs.idle_share(m).collect())
    assert runs.memory_profile(m).first()["least"] > 0
    steps = runs.timeline(m)
    assert steps.where("end_ms < start_ms").isEmpty() and {r.step for r in steps.select("step").distinct().collect()} == set(runs.STEPS)
    told = {k: runs.communication(x).first() for k, x in got.items()}
    assert all(t["total"] == t["redistribution"] + t["rounds"] > t["redistribution"] > 0 for t in told.values())
    assert told["original"]["rounds"] < told["no_balance_no_exclude"]["rounds"]
    assert runs.loglog_slope([1, 2, 4], [3, 6, 12]) == pytest.approx(1)
    assert runs.capacity([(1, True), (4, True), (9, False)]) == 4
    assert runs.report_cube(m).count() > 0 and runs.initial_reduction(10, 4) == 0.4


@pytest.mark.parametrize("change", [{}, {"layer_rows": 0}, {"exclude_unchanged": False}, {"discard_outer": False}, {"rebalance": "never"}, {"rebalance": "never", "exclude_unchanged": False, "discard_outer": False}])
def test_measures_by_round_follow_plain_arrays(spark, change):
    """What owners send, receive and hold in each round, against a simulation without Spark and without archives."""
    from ccengine.functions.color import FACTOR, PRIME, SHIFT
    from tests.test_kernels import simulate

    rng = np.random.default_rng(12)
    pairs = sorted({(int(max(a, b)), int(min(a, b))) for a, b in zip(rng.integers(0, 300, 260), rng.integers(0, 300, 260)) if a != b})
    rho, told = 4, []
    names = {"exclude_unchanged": "exclude", "discard_outer": "discard", "rebalance": "balance"}
    options = {names[k]: False for k in change if k in names}
    want = simulate(pairs, rho, own=lambda v: (v * FACTOR + SHIFT) % PRIME % rho, told=told, **options)
    run = connected_components(frame(spark, pairs), conf=CCConf(rho=rho, color="portable", pre_reduce="none", **change))
    assert labels(run.components) == want
    got = {(r["round"], r.pid): (r.sent, r.received, r.changed, r.outer_edges) for r in run.metrics.collect()}
    for key, row in told:
        assert got[key] == row, (key, row, got[key])
    assert len(told) >= run.rounds * 2 and run.rounds >= 2


@pytest.mark.parametrize("rho", [2, 8])
def test_theory_bounds_hold(spark, tangled, rho):
    edges, want = tangled
    cc = connected_components(edges).components.cache()
    report = theory.bound_report(cc, 330, rho)
    assert report["balanced_edges"] <= report["balanced_bound"]
    assert report["balanced_edges"] <= report["star_edges"]
    n, c = report["n"], report["components"]
    spread = ((n - c) * (rho - 1) / rho**2) ** 0.5
    assert abs(report["star_edges"] - report["star_expected"]) <= 4 * spread
    tree = {r.vertex: r.parent for r in rebalanced_forest(cc, rho).collect()}
    assert {v: tree[tree[p]] for v, p in tree.items()} == want


def test_the_archive_is_not_shuffled_in_a_round(spark, tangled):
    from ccengine.operators.components import archive_of, colored, compress, first_round, inboxes, local_forest, round_step, route
    from ccengine.plans.checkpoints import cut, fixed_plans

    conf = CCConf(rho=4)
    with fixed_plans(spark):
        out = cut(first_round(route(local_forest(colored(canonical_edges(tangled[0]), conf, 4), conf), 4), conf))
        archive = cut(archive_of(out, 4))
        for plan in (round_step(inboxes(out, [archive], 4), conf), compress([archive], out, 4)):
            text = plan._jdf.queryExecution().executedPlan().toString()
            assert text.count("Exchange REPARTITION") + text.count("Exchange hashpartitioning") <= 2, text
            for line, below in zip(text.splitlines(), text.splitlines()[1:]):
                assert not ("Exchange" in line and "ExistingRDD" in below and "a#" in below), text


def rmat_pairs(spark, scale, partitions):
    from ccengine.sources.rmat import rmat

    return rmat(spark, scale).repartition(partitions, "a", "b")


def test_the_default_spreads_edges_over_owners(spark):
    edges = rmat_pairs(spark, 12, 16).cache()
    auto = connected_components(edges, conf=CCConf(rows_per_owner=1500))
    first = auto.metrics.where("round = 0").agg(F.max("received").alias("most"), F.avg("received").alias("mean"), F.max("sent").alias("sent")).first()
    assert 8 <= auto.rho <= 40 and first["most"] <= 2 * first["mean"]
    plain = connected_components(edges, conf=CCConf(rho=auto.rho, **VARIANTS["no_balance_no_exclude"]))
    worst = plain.metrics.where("round = 0").agg(F.max("received"), F.max("sent")).first()
    assert worst[0] > 3 * first["most"] and worst[1] > 3 * first["sent"]
    assert labels(auto.components) == closure((r.a, r.b) for r in edges.collect())


def test_chosen_owners_are_bounded():
    conf = CCConf()
    assert conf.chosen_rho(0) == conf.chosen_rho(2_000_000) == 1 and conf.chosen_rho(2_000_001) == 2
    assert conf.chosen_rho(10**12) == -(-(10**12) // conf.most_rows_per_owner) and conf.chosen_rho(10**10) == 2155
    assert CCConf(rows_per_owner=1).chosen_rho(1000) == 10


def test_plain_forests_crowd_one_owner():
    # Four chunks whose trees all have vertex 2, which owner 1 holds, as the root.
    from ccengine.kernel.buf import forest_edges, tree_of

    own = np.array([0, 1, 1, 2, 0, 2, 3, 3, 0, 3, 1, 2, 0, 1, 2, 3])
    rng, got = np.random.default_rng(4), {}
    chunks = [rng.permutation(np.arange(3, 16))[:10] for _ in range(4)]
    for balance in (False, True):
        inbox = np.zeros(4, int)
        for chunk in chunks:
            u, v = chunk, np.concatenate(([2], chunk[:-1]))
            _, _, xu, xv = forest_edges(tree_of(u, v, own[u], own[v], "vector", balance))
            for a, b in zip(xu.tolist(), xv.tolist()):
                inbox[list({a, b})] += 1
        got[balance] = inbox
    assert got[False][1] == 40 and got[False][1] > 2 * np.delete(got[False], 1).max()
    assert got[True][1] < 0.7 * got[False][1] and got[True].max() <= 2 * got[True].mean()


def test_later_rounds_cost_local_roots_only(spark):
    """A path, dealt out at random, falls into many small trees at first; what rounds write follows what is left of them."""
    path = [(i, i + 1) for i in range(6000)]
    edges, got = frame(spark, path).repartition(8), {}
    for layer_rows in (10, 10**9):
        run = connected_components(edges, conf=CCConf(rho=8, layer_rows=layer_rows))
        assert run.rounds > 2 and run.components.where("component <> 0").isEmpty() and run.components.count() == 6001
        got[layer_rows] = {r["round"]: r.rows for r in run.metrics.groupBy("round").agg(F.sum("inner_rows").alias("rows")).collect()}
    assert got[10][0] == 6001 and got[10][run.rounds] <= 2 * run.rho + 10 * run.rho
    assert sum(got[10].values()) < 0.7 * sum(got[10**9].values())


def test_a_lost_run_goes_on(spark, tmp_path):
    from ccengine.plans.checkpoints import folder_names
    from ccengine.plans.rounds import RoundStore

    path = [(i * 7919 % 6007, (i + 1) * 7919 % 6007) for i in range(6000)]
    edges, conf = frame(spark, path).repartition(8), CCConf(rho=8, layer_rows=50)
    whole = connected_components(edges, conf=conf)
    assert whole.rounds >= 2
    store = RoundStore(spark, str(tmp_path / "rounds"))
    with pytest.raises(RuntimeError):
        connected_components(edges, conf=conf.but(max_rounds=whole.rounds - 1), store=store)
    assert store.last() == whole.rounds - 1
    again = connected_components(frame(spark, []), conf=conf, store=RoundStore(spark, str(tmp_path / "rounds")))
    assert again.rounds == whole.rounds and labels(again.components) == labels(whole.components) == closure(path)
    assert again.metrics.agg(F.sum("sent")).first() == whole.metrics.agg(F.sum("sent")).first()
    assert len([n for n in folder_names(spark, store.path) if n.startswith("round-")]) == 2
    with pytest.raises(ValueError):
        connected_components(edges, conf=conf.but(kernel="plain"), store=store)


def test_the_first_rule_of_change_does_not_end(spark):
    with pytest.raises(RuntimeError):
        connected_components(frame(spark, [(i, i + 1) for i in range(60)]).repartition(4), conf=CCConf(rho=4, change="pointer", max_rounds=25))
