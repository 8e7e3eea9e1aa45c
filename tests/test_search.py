"""The in-task engine against brute force, and its stated properties."""

import itertools

import numpy as np
import pytest

from spatial_bestmatch.functions.predicates import PREDICATES, holds_one, of_array
from spatial_bestmatch.operators import single, task
from spatial_bestmatch.operators.task import Budget
from spatial_bestmatch.operators.tree import PackedTree
from spatial_bestmatch.plans import estimate as E
from spatial_bestmatch.query import Edge, QueryGraph, blocks, chain, clique, cycle, random_graph, star, tree


def data(n, size, density, seed=0):
    rng = np.random.default_rng(seed)
    r = E.extent_for(density, size)
    out = {}
    for k in range(n):
        c = rng.random((size, 2))
        out[k] = (np.arange(size), np.hstack([c - r / 2, c + r / 2]))
    return out


GRAPHS = [chain(4), clique(4), cycle(4), star(4), tree([1, 1, 2]), random_graph(4, 5, 1)]


@pytest.mark.parametrize("q", GRAPHS, ids=lambda q: f"{len(q.edges)} edges")
@pytest.mark.parametrize("seed", range(4))
def test_systematic_equals_brute_force(q, seed):
    p = task.Problem(data(4, 6, 0.5, seed), q)
    best = p.costs(np.array(list(itertools.product(range(6), repeat=4)))).min()
    s = single.Systematic(p)
    assert s.run() and s.best_cost == best
    exact = single.Systematic(p, allowed=0)
    exact.run()
    assert (exact.best is not None) == (best == 0)
    for t in (
        task.local_search(p, Budget(rounds=30), seeds=32),
        single.guided_search(p, Budget(rounds=60), 0.3),
        task.evolve(p, Budget(generations=10), population=64),
        single.tabu_search(p, Budget(rounds=40)),
    ):
        assert t.best_cost >= best
        assert p.costs(t.best[None, :])[0] == t.best_cost
        costs = [r[3] for r in t.rows]
        assert costs == sorted(costs, reverse=True)


def test_systematic_with_other_predicates():
    q = QueryGraph(3, (Edge(1, 2, "northeast"), Edge(2, 3, "near", (("eps", 0.2),))))
    for seed in range(4):
        p = task.Problem(data(3, 6, 0.3, seed), q)
        best = p.costs(np.array(list(itertools.product(range(6), repeat=3)))).min()
        s = single.Systematic(p)
        assert s.run() and s.best_cost == best


def test_probe_equals_scan():
    q = chain(3)
    p = task.Problem(data(3, 400, 1.0), q)
    sols = p.random(np.random.default_rng(1), 50)
    best, top = p.best(sols, 1)
    r = p.rects[1]
    for k, s in enumerate(sols):
        met = np.zeros(len(r), int)
        for u in (0, 2):
            w = p.rects[u][s[u]]
            met += (r[:, 0] <= w[2]) & (w[0] <= r[:, 2]) & (r[:, 1] <= w[3]) & (w[1] <= r[:, 3])
        if met.max():
            assert top[k] == met.max() and best[k] == met.argmax()
        else:
            assert best[k] == -1


def test_local_maximum_cannot_be_improved():
    p = task.Problem(data(5, 200, 0.2), chain(5))
    found = []
    task.local_search(p, Budget(maxima=50), seeds=16, on_maxima=lambda s, c: found.append(s.copy()))
    sols = np.vstack(found)
    sat, vio = p.conflicts(p.tests(sols))
    for v in range(5):
        _, top = p.best(sols, v)
        assert not ((vio[:, v] > 0) & (top > sat[:, v])).any()


@pytest.mark.parametrize("penalise", ["min", "all"])
@pytest.mark.parametrize("worst_by", ["effective", "actual"])
def test_fast_forward_is_the_same_search(penalise, worst_by):
    """The same solutions, penalties and maxima as plain rounds, in far fewer of them."""
    p = task.Problem(data(5, 300, 0.05), chain(5))
    start = p.random(np.random.default_rng(1), 1)
    ends = []
    for forward in (True, False):
        memory = single.Penalties(p, 1, "hash")
        t = single.guided_search(p, Budget(maxima=5000, target_similarity=2.0, seconds=20), 0.005, fast_forward=forward, start=start, penalise=penalise, worst_by=worst_by, penalties=memory)
        ends.append((t.best_cost, t.maxima, memory.cells, t.forwarded))
    assert ends[0][:2] == ends[1][:2] and ends[0][3] > 150 and ends[1][3] == 0
    assert {k: v for k, v in ends[0][2].items()} == ends[1][2]


def test_guided_search_leaves_maxima():
    """With penalties it goes on to solutions that one descent does not reach; without, it ends at the first maximum."""
    p = task.Problem(data(6, 150, 0.06), chain(6))
    start = p.random(np.random.default_rng(2), 1)
    one = single.guided_search(p, Budget(rounds=5000), 0.0, start=start)
    more = single.guided_search(p, Budget(rounds=2000), 0.2, start=start)
    assert one.maxima == 1 and more.maxima > 20 and more.best_cost < one.best_cost
    dense = single.guided_search(p, Budget(rounds=2000), 0.2, start=start, memory="dense")
    assert (dense.best_cost, dense.maxima, dense.rows[-1][1:]) == (more.best_cost, more.maxima, more.rows[-1][1:])


def test_only_least_penalties_grow():
    p = task.Problem(data(3, 1, 0.0001), chain(3))  # nothing meets anything, and there is nowhere to go
    for rule, want in (("min", [1, 1, 1]), ("all", [2, 1, 1])):
        pen = single.Penalties(p, 1, "hash")
        pen.put(0, 0, 0, 1)
        single.guided_search(p, Budget(maxima=1, target_similarity=2.0), 0.5, start=np.zeros((1, 3), int), penalise=rule, penalties=pen)
        assert [pen.get(0, v, 0) for v in range(3)] == want


@pytest.mark.parametrize("pred", list(PREDICATES))
def test_tree_and_grid_equal_scan(pred):
    rng = np.random.default_rng(5)
    params = (("eps", 0.05),) if pred == "near" else ()
    q = QueryGraph(4, (Edge(1, 2, pred, params), Edge(2, 3), Edge(2, 4, "near", (("eps", 0.03),))))
    sets = data(4, 300, 2.0)
    sets[1] = (sets[1][0], np.hstack([sets[1][1][:, :2], sets[1][1][:, :2] + rng.random((300, 2)) * 0.2]))
    sols = task.Problem(sets, q).random(rng, 60)
    found = []
    for index in ("grid", "tree"):
        p = task.Problem(sets, q, index=index)
        p.trace = task.Trace(Budget(rounds=1), 3)
        best, top = p.best(sols, 1)
        met = np.zeros((60, 300), int)
        for u, name, a in p.near[1]:
            met += PREDICATES[name].holds(of_array(p.rects[1][None, :, :]), of_array(p.boxes(sols, u)[:, None, :]), a)
        assert (top[met.max(1) > 0] == met.max(1)[met.max(1) > 0]).all() and (best == np.where(met.max(1) > 0, met.argmax(1), -1)).all()
        boxes = lambda s, p=p: [p.box(v, int(o)) for v, o in enumerate(s)]
        assert [p.best_one(boxes(s), s.tolist(), 1)[0] for s in sols] == best.tolist()
        penalty = rng.integers(0, 3, (60, 300)) if not found else penalty  # noqa: F821
        worth = met - 0.4 * penalty
        got, value = p.best(sols, 1, lambda r, o, penalty=penalty: 0.4 * penalty[r, o])
        want = np.where(met > 0, worth, -np.inf)
        assert (got == np.where(met.max(1) > 0, want.argmax(1), -1)).all() and np.allclose(value[met.max(1) > 0], want.max(1)[met.max(1) > 0])
        above = p.best(sols, 1, more_than=met.max(1) - 0.5)
        assert (above[0] == best).all() and (p.best(sols, 1, more_than=met.max(1).astype(float))[1] <= met.max(1)).all()
        found.append((best, top, p.trace.nodes))
    assert found[1][2] > 0 and (found[0][0] == found[1][0]).all()


def test_scalar_predicates_equal_the_arrays():
    rng = np.random.default_rng(6)
    a, b = (np.sort(rng.integers(0, 5, (400, 2, 2)), axis=1).reshape(400, 4).astype(float) for _ in range(2))
    for name, p in PREDICATES.items():
        want = p.holds(of_array(a), of_array(b), {"eps": 1.0})
        assert [holds_one(name, tuple(x), tuple(y), {"eps": 1.0}) for x, y in zip(a.tolist(), b.tolist(), strict=True)] == want.tolist()


def test_tree_walk_opens_few_nodes():
    """Windows that meet nothing cost the root alone; a walk leaves out what cannot beat the best, in the printed order."""
    rects = data(1, 4096, 0.5)[0][1]
    tree = PackedTree(rects, 8)
    assert tree.height == 4 and tree.best_one([(5.0, 5.0, 6.0, 6.0)]) == (-1, 0.0, 1, 0)
    near = [(tuple(rects[k]), tuple(rects[k] + 1e-4)) for k in range(0, 4096, 64)]
    got = [tree.best_one(list(w)) for w in near]
    assert all(v < 60 for _, _, v, _ in got) and sum(p for _, _, _, p in got) > 0
    assert all(worth == 2 for _, worth, _, _ in got)
    assert sorted(tree.near_one(tuple(rects[7]))) == sorted(task.GridIndex(rects, 0.02).near_one(tuple(rects[7])))
    # Three entries: the first meets both windows and holds nothing, the second holds an object of one, the third is left out.
    entries = np.array([[0, 0, 1, 1], [9, 9, 10, 10], [20, 0, 21, 1], [21, 0, 22, 1], [0, 30, 1, 31], [0, 31, 1, 32]], float)
    example = PackedTree(entries, 2)
    assert example.height >= 2
    best, most, visited, pruned = example.best_one([(5.0, 5.0, 6.0, 6.0), (20.5, 0.5, 21.5, 0.7)])
    assert most == 1 and best in (2, 3) and visited <= 5


DISTINCT = [chain(3, dataset_of=(0, 0, 0), distinct_objects=True), clique(3, dataset_of=(0, 0, 0), distinct_objects=True), QueryGraph(4, chain(4).edges, (0, 1, 0, 1), True), QueryGraph(4, star(4).edges, (0, 1, 1, 1), True)]


@pytest.mark.parametrize("q", DISTINCT, ids=range(4))
@pytest.mark.parametrize("index", ["grid", "tree"])
def test_distinct_objects_in_all_searches(q, index):
    for seed in range(3):
        for density in (0.02, 0.4):
            p = task.Problem(data(2, 7, density, seed), q, index=index)
            every = np.array(list(itertools.product(range(7), repeat=q.n)))
            every = every[~p.clashing(every)]
            best = p.costs(every).min()
            s = single.Systematic(p)
            assert s.run() and s.best_cost == best and not p.clashing(s.best[None, :])[0]
            seen = []
            runs = [
                task.local_search(p, Budget(rounds=40), seeds=32, on_maxima=lambda x, c: seen.append(x.copy()), keep=3),
                task.local_search(p, Budget(rounds=40), seeds=32, rebind="random"),
                single.guided_search(p, Budget(rounds=200), 0.3),
                task.evolve(p, Budget(generations=15), population=64),
                task.evolve(p, Budget(generations=15), population=64, plateaus=True, spread=0.3, crossover="one_point"),
                task.evolve(p, Budget(generations=15), population=64, mutation="random"),
                single.tabu_search(p, Budget(rounds=60)),
                single.feature_search(p, Budget(rounds=60)),
            ]
            for t in runs:
                assert not p.clashing(t.best[None, :])[0] and p.costs(t.best[None, :])[0] == t.best_cost >= best
            assert runs[0].best_cost == best and runs[3].best_cost == best
            assert not any(p.clashing(x).any() for x in seen) and not any(p.clashing(np.array([x]))[0] for x in runs[0].kept)
    tiny = data(1, 50, 0.00001)
    chain3 = chain(3, dataset_of=(0, 0, 0), distinct_objects=True)
    assert task.local_search(task.Problem(tiny, chain3), Budget(rounds=20), seeds=16).similarity < 1.0
    with pytest.raises(ValueError):
        task.Problem(data(1, 2, 0.1), chain3)


def test_kept_solutions_are_the_best_seen():
    p = task.Problem(data(5, 60, 0.3), chain(5))
    seen: dict = {}
    t = task.Trace(Budget(rounds=1), 4, keep=5)
    rng = np.random.default_rng(0)
    for k in range(30):
        sols = p.random(rng, 20)
        costs = p.costs(sols)
        t.see(sols, costs, k)
        seen |= {tuple(map(int, s)): int(c) for s, c in zip(sols, costs, strict=True)}
    assert [c for _, c in t.solutions] == sorted(seen.values())[:5] and all(seen[s] == c for s, c in t.solutions)


def test_tabu_never_returns_within_the_tenure():
    p = task.Problem(data(4, 12, 0.3), chain(4))
    path: list = []
    single.tabu_search(p, Budget(rounds=300, target_similarity=2.0), tenure=50, on_visit=path.append)
    assert len(path) > 200 and all(path[k] not in path[max(0, k - 50) : k] for k in range(len(path)))
    crowded = task.Problem({0: (np.arange(2), np.array([[0.0, 0, 1, 1], [0, 0, 1, 1]])), 1: (np.arange(20), np.tile([0.0, 0, 1, 1], (20, 1)))}, chain(2))
    path.clear()
    single.tabu_search(crowded, Budget(rounds=40, target_similarity=2.0), tenure=100, on_visit=path.append)
    assert len(set(path)) == len(path) == 40  # every solution once, the twentieth object of a variable too


def test_features_and_assignments_are_punished_differently():
    p = task.Problem(data(6, 200, 0.05), chain(6))
    start = p.random(np.random.default_rng(3), 1)
    by_feature = single.feature_search(p, Budget(rounds=400, target_similarity=2.0), start=start[0])
    descent = single.guided_search(p, Budget(rounds=400), 0.0, start=start)
    assert by_feature.maxima > 10 and by_feature.best_cost <= descent.best_cost


def test_islands_exchange_their_best():
    p = task.Problem(data(6, 200, 0.05), chain(6))
    params = E.default_params(E.problem_bits([200] * 6))
    own = [task.Population(p, p.random(np.random.default_rng(k), 40), np.random.default_rng(k), params) for k in range(3)]
    before = [x.costs.copy() for x in own]
    tops = [x.sols[x.costs.argmin()].copy() for x in own]
    task.migrate(own, 4)
    for k in range(3):
        assert any((s == tops[k - 1]).all() for s in own[k].sols) and own[k].costs.sum() <= before[k].sum() and (own[k].costs == p.costs(own[k].sols)).all()
    t = task.evolve(p, Budget(generations=12), population=40, islands=3, migrate_every=3)
    assert p.costs(t.best[None, :])[0] == t.best_cost


def test_variants_do_what_sets_them_apart():
    p = task.Problem(data(8, 300, 0.08), chain(8))
    first = p.random(np.random.default_rng(4), 200)
    run = lambda **o: task.evolve(p, Budget(generations=15), population=200, start=first, **o)
    # Without mutation no object comes in that the start does not hold; with the index it does.
    x = task.Population(p, first.copy(), np.random.default_rng(0), E.default_params(E.problem_bits(p.sizes)), mutation="none")
    for g in range(10):
        x.step(g)
    assert all(set(x.sols[:, v]) <= set(first[:, v]) for v in range(8))
    assert run().best_cost < run(mutation="none").best_cost and run().best_cost < run(mutation="random").best_cost
    # One-point crossover keeps a prefix, the greedy one the variables that already agree.
    ok = p.tests(first)
    kept = task.keep_set(p, ok, 4)
    links = lambda k: sum((ok[:, e] & k[:, i] & k[:, j]).sum() for e, (i, j, _) in enumerate(p.edges))
    assert links(kept) > links(np.tile(np.arange(8) < 4, (200, 1)))
    # Selection raises the share of good members by rank, by share and by whole shares.
    rng, costs = np.random.default_rng(1), p.costs(first)
    for kind in ("tournament", "ranking", "proportional", "remainder"):
        assert np.mean([costs[task.select(rng, costs, kind, 3, 7)].mean() for _ in range(30)]) < costs.mean()
    sure = np.bincount(task.select(rng, costs, "remainder", 3, 7), minlength=200)
    share = (7 - costs + 1e-9) / (7 - costs + 1e-9).sum() * 200
    assert (sure >= np.floor(share)).all()
    # Local maxima start no worse than random ones, and random re-binding climbs less than the index.
    assert task.evolve(p, Budget(generations=0), population=100, init="local_maxima").best_cost <= task.evolve(p, Budget(generations=0), population=100).best_cost
    assert task.local_search(p, Budget(rounds=15), seeds=64).best_cost < task.local_search(p, Budget(rounds=15), seeds=64, rebind="random").best_cost


def test_tournament_never_raises_mean_cost_and_keeps_size():
    rng = np.random.default_rng(3)
    costs = rng.integers(0, 9, 200)
    w = task.tournament(rng, costs, 3)
    assert len(w) == 200 and costs[w].mean() <= costs.mean()
    for kind in ("ranking", "proportional", "remainder"):
        assert len(task.select(rng, costs, kind, 3, 9)) == 200


def test_keep_set_of_the_worked_example():
    q = QueryGraph(6, tuple(Edge(*e) for e in [(4, 6), (1, 6), (1, 4), (2, 6), (3, 6), (4, 5), (2, 3), (1, 3), (1, 5), (3, 5), (2, 4)]))
    p = task.Problem(data(6, 2, 0.1), q)
    ok = np.array([[True] * 7 + [False] * 4])
    assert np.flatnonzero(task.keep_set(p, ok, 3)[0]).tolist() == [0, 3, 5]
    assert [task.crossover_point(g, 10, 4) for g in (0, 9, 10, 20, 40)] == [1, 1, 2, 3, 3]


def test_limits_and_edge_cases():
    with pytest.raises(ValueError):
        Budget()
    with pytest.raises(ValueError):
        task.Problem({0: (np.arange(1), np.zeros((1, 4))), 1: (np.zeros(0, int), np.zeros((0, 4)))}, chain(2))
    one = task.Problem({0: (np.arange(1), np.array([[0.0, 0, 1, 1]])), 1: (np.arange(1), np.array([[1.0, 1, 2, 2]]))}, chain(2))
    assert task.local_search(one, Budget(rounds=0), seeds=1).best_cost == 0  # touching counts
    lone = task.Problem(data(1, 5, 0.1), QueryGraph(1, ()))
    assert task.local_search(lone, Budget(rounds=1), seeds=2).similarity == 1.0


def test_same_seed_same_result():
    p = task.Problem(data(6, 300, 0.1), chain(6))
    runs = [task.evolve(p, Budget(generations=6), population=64, seed=5) for _ in range(2)]
    assert (runs[0].best == runs[1].best).all()


def test_estimates():
    for n in (2, 5, 15):
        for kind in ("chain", "clique"):
            for sol in (1.0, 10.0, 1e5):
                assert E.expected_uniform(kind, n, 100_000, E.density_for(kind, n, 100_000, sol)) == pytest.approx(sol)
    assert E.density_for("chain", 5, 100_000) == pytest.approx(0.01406, abs=1e-5)
    assert E.density_for("clique", 15, 100_000) == pytest.approx(0.29843, abs=1e-5)
    s = [E.DatasetStats(k, 1000, 0.02, 0.02, 0.4) for k in range(4)]
    assert E.expected_mixed(s, chain(4)) == pytest.approx(E.expected_acyclic(s, chain(4)))
    assert E.expected_mixed(s, clique(4)) == pytest.approx(E.expected_clique(s, clique(4)))
    assert E.expected_mixed(s, cycle(4)) is None
    p = E.default_params(E.problem_bits([100_000] * 15))
    assert (p.population, p.tournament, p.crossover_every) == (24914, 12, 2491)
    assert E.constrainedness(0.5) == "over-constrained" and E.constrainedness(5) == "hard"


def test_graphs():
    assert len(blocks(tree([1, 1, 2]))) == 3 and len(blocks(clique(4))) == 1
    q = random_graph(6, 11, 2)
    assert len(q.edges) == 11 and len(q.components) == 1
    assert QueryGraph.from_json(q.to_json()) == q
    with pytest.raises(ValueError):
        QueryGraph(2, (Edge(1, 2), Edge(2, 1)))
