import numpy as np
import pytest

from ccengine.kernel.buf import Options, final_labels, forest_edges, owner_step, tree_of
from ccengine.kernel.rebalance import balanced_parents, local_roots
from ccengine.kernel.unionfind import KERNELS, stars
from tests.helpers import closure


def graphs(count=60):
    for seed in range(count):
        rng = np.random.default_rng(seed)
        n, m = int(rng.integers(2, 80)), int(rng.integers(1, 120))
        yield rng, n, rng.integers(0, n, m), rng.integers(0, n, m)


@pytest.mark.parametrize("kernel", KERNELS)
def test_roots_are_the_least_vertices(kernel):
    for _, _, a, b in graphs():
        ids, root = stars(a * 7 - 50, b * 7 - 50, kernel)
        want = closure(zip((a * 7 - 50).tolist(), (b * 7 - 50).tolist()))
        assert dict(zip(ids.tolist(), root.tolist())) == want


def test_balanced_trees_have_two_levels_and_keep_colors_together():
    for rng, n, a, b in graphs():
        root = KERNELS["vector"](n, a, b)
        color = rng.integers(0, 4, n)
        lead = local_roots(root, color)
        parent = balanced_parents(root, lead)
        assert (parent[parent[parent]] == root).all()
        inner = lead != np.arange(n)
        assert (color[parent[inner]] == color[inner]).all()
        assert not np.isin(np.flatnonzero(inner), parent[np.arange(n) != parent]).any()


def test_a_forest_keeps_connectivity_and_loops():
    for rng, n, a, b in graphs():
        a, b = np.append(a, 1000), np.append(b, 1000)
        color = np.arange(1001) % 3
        u, v, _, _ = forest_edges(tree_of(a, b, color[a], color[b], "vector", True))
        assert closure(zip(u.tolist(), v.tolist())) == closure(zip(a.tolist(), b.tolist()))


def test_worked_example_of_one_owner():
    # Owner 2 holds a star at 2, which owner 1 owns; 4, 8 and 12 are owner 0's; 5, 6 and 7 are its own.
    color = {2: 1, 4: 0, 8: 0, 12: 0, 5: 2, 6: 2, 7: 2}
    edges = [(4, 2), (8, 2), (5, 2), (6, 2), (7, 2), (12, 8)]
    u, v = (np.array(x) for x in zip(*edges))
    inbox = {"u": u, "v": v, "xu": np.array([color[x] for x in u.tolist()]), "xv": np.array([color[x] for x in v.tolist()])}
    none = {k: np.empty(0, np.int64) for k in ("v", "p", "xv", "xp")}
    delta, sent, counters = owner_step(2, none, inbox, Options("vector", True, True, True, "inner"))
    tree = tree_of(u, v, inbox["xu"], inbox["xv"], "vector", True)
    assert dict(zip(tree.ids.tolist(), tree.ids[tree.parent].tolist())) == {2: 2, 4: 2, 5: 2, 6: 5, 7: 5, 8: 4, 12: 4}
    assert {(a, b) for a, b, to in zip(sent["u"].tolist(), sent["v"].tolist(), sent["dest"].tolist()) if to == 0} == {(8, 4), (12, 4)}
    assert set(delta["v"].tolist()) == {5, 6, 7}
    assert counters["changed"] == 2
    _, plain, _ = owner_step(2, none, inbox, Options("vector", False, False, True, "inner"))
    _, balanced, _ = owner_step(2, none, inbox, Options("vector", True, False, True, "inner"))
    assert [int((x["dest"] == 1).sum()) for x in (plain, balanced)] == [6, 2]


def test_worked_example_of_the_count_of_changes():
    # 12 hangs under 2 from before; all other pointers are new. 8, 12, 4 and 5 are counted: 6 and 7 stay inside owner 2.
    color = {2: 1, 4: 0, 8: 0, 12: 0, 5: 2, 6: 2, 7: 2}
    edges = [(8, 2), (12, 8), (6, 4), (7, 6), (7, 5), (5, 4)]
    u, v = (np.array(x) for x in zip(*edges))
    inbox = {"u": u, "v": v, "xu": np.array([color[x] for x in u.tolist()]), "xv": np.array([color[x] for x in v.tolist()])}
    state = {"v": np.array([12]), "p": np.array([2]), "xv": np.array([0]), "xp": np.array([1])}
    _, sent, counters = owner_step(2, state, inbox | {"u": np.append(u, 4), "v": np.append(v, 2), "xu": np.append(inbox["xu"], 0), "xv": np.append(inbox["xv"], 1)}, Options("vector", True, True, True, "inner", "pointer"))
    assert counters["changed"] == 4
    assert {(a, b) for a, b in zip(sent["u"].tolist(), sent["v"].tolist())} == {(8, 4), (12, 4), (4, 2), (5, 2)}


def test_labels_from_pointers():
    v, p = np.array([9, 4, 7, 5]), np.array([4, 1, 7, 4])
    assert final_labels(v, p).tolist() == [1, 1, 7, 1]


def simulate(edges, rho, resend="inner", rounds=60, own=None, told=None, **change):
    """The whole method over plain arrays; None if it doesn't settle. told takes ((round, owner), counters)."""
    own = own or (lambda x: (x * 2654435761 >> 7) % rho)
    opt = Options("vector", **({"balance": True, "exclude": True, "discard": True, "resend": resend} | change))
    inbox = {i: [e for e in edges if i in (own(e[0]), own(e[1]))] for i in range(rho)}
    state = {i: {} for i in range(rho)}
    for number in range(rounds):
        out, changed = {i: [] for i in range(rho)}, 0
        for i in range(rho):
            if not inbox[i] and not state[i]:
                continue
            u, v = (np.array(x, np.int64) for x in (zip(*inbox[i]) if inbox[i] else ((), ())))
            sv, sp = np.array(list(state[i]), np.int64), np.array(list(state[i].values()), np.int64)
            held = {"v": sv, "p": sp, "xv": np.array([own(x) for x in sv.tolist()], np.int64), "xp": np.array([own(x) for x in sp.tolist()], np.int64)}
            got = {"u": u, "v": v, "xu": np.array([own(x) for x in u.tolist()], np.int64), "xv": np.array([own(x) for x in v.tolist()], np.int64)}
            delta, sent, counters = owner_step(i, held, got, opt)
            state[i] |= dict(zip(delta["v"].tolist(), delta["p"].tolist()))
            if told is not None:
                told.append(((number, i), tuple(counters[k] for k in ("sent", "received", "changed", "outer_edges"))))
            changed += counters["changed"]
            for a, b, to in zip(sent["u"].tolist(), sent["v"].tolist(), sent["dest"].tolist()):
                out[to].append((a, b))
        inbox = out
        if number and not changed or not any(out.values()):
            label = {}
            for i in range(rho):
                v, p = np.array(list(state[i]), np.int64), np.array(list(state[i].values()), np.int64)
                label |= {a: b for a, b in zip(v.tolist(), final_labels(v, p).tolist()) if own(a) == i}
            return label
    return None


def random_edges(seed):
    rng = np.random.default_rng(seed)
    n, m = int(rng.integers(5, 100)), int(rng.integers(3, 120))
    pairs = zip(rng.integers(0, n, m).tolist(), rng.integers(0, n, m).tolist())
    return sorted({(max(a, b), min(a, b)) for a, b in pairs if a != b}) or [(1, 0)], int(rng.integers(2, 9))


@pytest.mark.parametrize("change", [{}, {"exclude": False}, {"discard": False}, {"balance": False}, {"balance": False, "exclude": False, "discard": False}, {"resend": "any"}])
def test_exclusion_and_discarding_lose_nothing(change):
    for seed in range(80):
        edges, rho = random_edges(seed)
        assert simulate(edges, rho, **change) == closure(edges), (seed, rho)


def test_local_roots_must_resend_when_others_pointers_are_discarded():
    wrong = sum(simulate(*random_edges(seed), resend="none") != closure(random_edges(seed)[0]) for seed in range(120))
    assert wrong > 0


def peak_of_a_star(rounds=2, n=200_000, **options):
    """Bytes for each edge that an owner takes at most, beyond the edges themselves: a star whose root is its own, first as messages, then as what it holds."""
    import tracemalloc

    opt = Options("vector", **({"balance": False, "exclude": True, "discard": True, "resend": "inner"} | options))
    u = np.random.default_rng(5).permutation(np.arange(1, n + 1) * 4)
    edges = {"u": u, "v": np.zeros(n, np.int64), "xu": (u // 4 % 8).astype(np.int32), "xv": np.zeros(n, np.int32)}
    held = {name: edges[end][:0] for name, end in zip(("v", "p", "xv", "xp"), edges)}
    most = 0
    for _ in range(rounds):
        tracemalloc.start()
        held, sent, counters = owner_step(0, held, edges, opt)
        most = max(most, tracemalloc.get_traced_memory()[1] / n)
        tracemalloc.stop()
        assert counters["received"] == n and held["p"].max() == 0 and counters["inner_rows"] == n // 8 + 1
        assert sent["dest"].size == (0 if counters["changed"] == 0 and opt.exclude else n * 7 // 8)
    return most


def test_an_owner_that_holds_all_pointers_takes_little_memory():
    assert peak_of_a_star(discard=False) < 110


def test_owners_answer_in_batches():
    import pyarrow as pa

    from ccengine.operators.components import COUNTER, MESSAGE, OUT_ROWS, STATE, _by_owner

    n = 2 * OUT_ROWS + 5
    u, big = np.arange(n, dtype=np.int64) * 2 + (1 << 60), 1 << 60
    color = np.zeros(n, np.int32)
    kind = np.where(u % 4 == 0, STATE, MESSAGE).astype(np.int8)
    table = pa.table({"pid": color, "kind": kind, "u": u, "v": np.full(n, big), "xu": color, "xv": color, "raw": np.ones(n, bool)})
    counter = pa.table({"pid": [0], "kind": [COUNTER], "u": [None], "v": [None], "xu": [0], "xv": [0], "raw": [True]}).cast(table.schema)
    out = list(_by_owner(iter(pa.concat_tables([counter, table]).to_batches(10_000)), {"kernel": "vector", "balance": False, "exclude": True, "discard": True, "resend": "inner", "change": "known"}, "own"))
    assert max(b.num_rows for b in out) <= OUT_ROWS
    told = pa.Table.from_batches(out)
    of = lambda k: told.filter(pa.array(told["kind"].to_numpy() == k))
    assert set(of(STATE)["u"].to_pylist()) == set(u.tolist()) - {big} and set(of(STATE)["v"].to_pylist()) == {big}
    assert dict(of(COUNTER)["stats"][0].as_py())["received"] == int((kind == MESSAGE).sum())


def test_an_owner_that_sends_all_pointers_takes_little_memory():
    assert peak_of_a_star(exclude=False) < 85
