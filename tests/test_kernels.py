"""Kernels against golden traces, an independent naive replay, and the identities between strategies."""

import itertools

import numpy as np
import pytest

from recallfirst.kernels.ordering import Run, Stop, play
from recallfirst.sources.tables import places_rows
from recallfirst.workloads import PLACE_TRACES


def arrays(rows):
    return [np.array(c, np.int64) for c in zip(*rows, strict=True)]


def trace(rows, strategy, **kw):
    run = play(Run(*arrays(rows), ask="best_pair"), strategy, **kw)
    return [(x[3], x[4], x[5]) for x in run.rows]


@pytest.mark.parametrize("name", PLACE_TRACES)
def test_golden_traces(name):
    strategy, params, golden = PLACE_TRACES[name]
    got = " ".join(f"{chr(97 + u)}{chr(97 + v)}{'+' if y else '-'}" for u, v, y in trace(places_rows(), strategy, **params))
    assert got == golden


def random_pairs(rng, n, missing):
    entity = rng.integers(0, max(1, n // 2), n)
    rows = [(u, v, int(rng.integers(0, 1_000_001)), int(entity[u]), int(entity[v])) for u, v in itertools.combinations(range(n), 2) if rng.random() >= missing]
    return rows or [(0, 1, 500_000, int(entity[0]), int(entity[1]))]


def naive(rows, score):
    """Recompute everything at each step: clusters as sets, walls as pairs of frozen sets."""
    cluster = {r: frozenset([r]) for x in rows for r in x[:2]}
    walls, out = set(), []
    while True:
        open_rows = [r for r in rows if cluster[r[0]] != cluster[r[1]] and frozenset([cluster[r[0]], cluster[r[1]]]) not in walls]
        if not open_rows:
            return out
        u, v, _, a, b = max(open_rows, key=lambda r: (score(r, cluster), r[2] if score.__name__ == "grown" else 0, -r[0], -r[1]))
        out.append((u, v, a == b))
        x, y = cluster[u], cluster[v]
        if a == b:
            for r in x | y:
                cluster[r] = x | y
            walls = {frozenset((x | y) if c in (x, y) else c for c in w) for w in walls}
        else:
            walls.add(frozenset([x, y]))


def likely(r, cluster):
    return r[2]


def grown(r, cluster):
    return len(cluster[r[0]]) * len(cluster[r[1]]) * r[2]


@pytest.mark.parametrize("seed", range(25))
def test_edge_orders_equal_naive_replay(seed):
    rng = np.random.default_rng(seed)
    rows = random_pairs(rng, int(rng.integers(2, 11)), rng.choice([0, 0.3, 0.7]))
    assert trace(rows, "likelihood_first") == naive(rows, likely)
    assert trace(rows, "benefit_edge", window=None) == naive(rows, grown)


@pytest.mark.parametrize("seed", range(20))
def test_identities(seed):
    rng = np.random.default_rng(100 + seed)
    rows = random_pairs(rng, int(rng.integers(3, 12)), 0.2)
    likelihood = trace(rows, "likelihood_first")
    assert trace(rows, "benefit_edge", window=1) == likelihood
    assert trace(rows, "hybrid", window=1, tau=0, theta=-1) == likelihood  # all deferred
    assert trace(rows, "hybrid", window=1, tau=None, theta=len(rows)) == likelihood
    sizes, hybrid = trace(rows, "size_ordered"), trace(rows, "hybrid", window=1, tau="n", theta=None)
    assert {x[2] for x in sizes} == {x[2] for x in hybrid}
    assert sum(x[2] for x in sizes) == sum(x[2] for x in hybrid)


@pytest.mark.parametrize("strategy,kw", [("likelihood_first", {}), ("benefit_edge", {"window": 3}), ("size_ordered", {}), ("hybrid", {"window": "n"}), ("batched", {"inner": "hybrid"}), ("batched", {"inner": "benefit_edge", "window": "n"})])
def test_every_question_was_open_and_everything_is_resolved(strategy, kw):
    rng = np.random.default_rng(5)
    for _ in range(15):
        n = int(rng.integers(3, 12))
        rows = random_pairs(rng, n, 0)
        run = play(Run(*arrays(rows)), strategy, **kw)
        entity = {u: a for r in rows for u, a in ((r[0], r[3]), (r[1], r[4]))}
        k = len(set(entity.values()))
        labels = [x[5] for x in run.rows]
        assert sum(labels) == n - k
        assert len(labels) >= n - k + k * (k - 1) // 2
        assert len({x[3:5] for x in run.rows}) == len(run.rows)
        assert run.found == run.goal == sum(x * (x - 1) // 2 for x in np.bincount(list(entity.values())))


def test_batches_never_ask_what_others_in_the_batch_could_answer():
    rng = np.random.default_rng(9)
    for _ in range(20):
        rows = random_pairs(rng, 10, 0.2)
        run = Run(*arrays(rows), ask="best_pair")
        picked = run.independent(run.in_window_order(3), 5)
        parent = list(range(run.n))

        def find(x, parent=parent):
            while parent[x] != x:
                x = parent[x]
            return x

        for e in picked:
            a, b = find(int(run.a[e])), find(int(run.b[e]))
            assert a != b
            parent[b] = a


@pytest.mark.parametrize("inner,window", [("likelihood_first", 1), ("benefit_edge", 1), ("benefit_edge", "n"), ("hybrid", 1), ("hybrid", "n")])
def test_batches_take_few_rounds(inner, window):
    """The window ranks and the batch size bounds: rounds are far fewer than questions for every window."""
    rng = np.random.default_rng(4)
    entity = np.arange(60) // 6
    rows = [(u, v, int(900_000 - rng.integers(0, 200_000) if entity[u] == entity[v] else rng.integers(0, 100_000)), int(entity[u]), int(entity[v])) for u, v in itertools.combinations(range(60), 2)]
    run = play(Run(*arrays(rows)), "batched", inner=inner, window=window, batch=10)
    assert len(run.rows) >= 50 + 45
    assert max(x[1] for x in run.rows) <= len(run.rows) / 3


def naive_window(rows, w, n):
    """Benefit order with a window, everything recomputed at each step."""
    cluster, walls, out = {r: frozenset([r]) for x in rows for r in x[:2]}, set(), []
    order = sorted(rows, key=lambda r: (-r[2], r[0], r[1]))
    while True:
        window, seen = [], set()
        for r in order:
            k = frozenset([cluster[r[0]], cluster[r[1]]])
            if len(k) == 2 and k not in walls and k not in seen:
                seen.add(k)
                window.append(r)
        if not window:
            return out
        u, v, _, a, b = max(window[:w], key=lambda r: len(cluster[r[0]]) * len(cluster[r[1]]) * r[2])
        out.append((u, v, a == b))
        x, y = cluster[u], cluster[v]
        if a == b:
            for r in x | y:
                cluster[r] = x | y
            walls = {frozenset((x | y) if c in (x, y) else c for c in k) for k in walls}
        else:
            walls.add(frozenset([x, y]))


@pytest.mark.parametrize("seed", range(20))
def test_windows_equal_naive_replay(seed):
    rng = np.random.default_rng(seed)
    rows = random_pairs(rng, int(rng.integers(2, 12)), rng.choice([0, 0.3]))
    for w in (2, 3, 5, 11):
        assert trace(rows, "benefit_edge", window=w) == naive_window(rows, w, 12)


def test_stops_and_edge_cases():
    rows = places_rows()
    assert len(play(Run(*arrays(rows), stop=Stop(max_questions=3)), "likelihood_first").rows) == 3
    assert play(Run(*arrays(rows), stop=Stop(at_recall=True)), "hybrid", window="n").found == 4
    assert not play(Run(*arrays(rows), stop=Stop(min_benefit=10**9)), "benefit_edge", window="n").rows
    same = [(u, v, 500_000, 0, 0) for u, v in itertools.combinations(range(5), 2)]
    assert len(trace(same, "likelihood_first")) == 4
    alone = [(u, v, 0, u, v) for u, v in itertools.combinations(range(4), 2)]
    assert len(trace(alone, "size_ordered")) == 6


def complete_run(stop=None):
    from recallfirst.kernels import replays

    entity = np.repeat(np.arange(14), [12, 9, 6, 4, 4, 3, 2, 2, 2, 1, 1, 1, 1, 1])
    return Run.complete(np.arange(len(entity)), entity, replays.noise("mild", len(entity)), 3, stop)


@pytest.mark.parametrize("params", [{"window": 1}, {"window": "n"}, {"window": 3, "theta": 0}, {"window": None, "tau": 2}])
def test_hybrid_with_its_table_asks_what_it_asks_without(params, monkeypatch):
    for strategy, more in (("hybrid", {}), ("batched", {"inner": "hybrid"})):
        run = complete_run()
        with_table = play(run.again(), strategy, **params, **more).rows
        with monkeypatch.context() as m:
            m.setattr(Run, "gains", lambda self, processed: None)
            assert play(run.again(), strategy, **params, **more).rows == with_table


def test_window_looks_at_the_front_of_the_list_alone():
    run = complete_run(Stop(max_questions=3))
    run.live = run.live.repeat(50)  # a long list whose rest is never needed
    play(run, "benefit_edge", window=2)
    assert len(run.rows) == 3 and run.far < len(run.live) // 2


def test_loss_makes_its_pairs_once(monkeypatch):
    from recallfirst.kernels import replays

    run, made, complete = complete_run(), [], Run.complete
    monkeypatch.setattr(replays.Run, "complete", lambda *a: made.append(1) or complete(*a))
    assert replays.loss(run.ids, run.entity, replays.noise("mild", run.n), 3, "benefit_edge", {"window": "n"})[1] > 0 and len(made) == 1


@pytest.mark.parametrize("strategy,params", [("likelihood_first", {}), ("benefit_edge", {"window": 1}), ("benefit_edge", {"window": "n"}), ("batched", {"inner": "benefit_edge", "window": "n"})])
def test_no_answers_in_a_row_are_taken_together(strategy, params, monkeypatch):
    """Only yes-answers are applied one by one; stops between the others end a run where single questions would."""
    single, answer = [], Run.answer
    monkeypatch.setattr(Run, "answer", lambda run, *x: single.append(x) or answer(run, *x))
    rows = random_pairs(np.random.default_rng(3), 60, 0.1)
    whole = play(Run(*arrays(rows)), strategy, **params).rows
    assert len(single) == sum(x[5] for x in whole) < len(whole) / 4
    if strategy != "batched":
        for most in range(0, len(whole), 29):
            assert play(Run(*arrays(rows), stop=Stop(max_questions=most)), strategy, **params).rows == whole[:most]
        yes = [x[0] for x in whole if x[5]]
        assert play(Run(*arrays(rows), stop=Stop(max_positive=3)), strategy, **params).rows == whole[: yes[2]]


def test_pairs_of_complete_runs_come_in_stable_order():
    from recallfirst.kernels.ordering import every_two, rising

    for n in range(6):
        assert [x.tolist() for x in every_two(n)] == [x.tolist() for x in np.triu_indices(n, 1)]
    key = np.random.default_rng(1).integers(0, 50, 3_000)
    assert (rising(key) == np.argsort(key, kind="stable")).all()


def test_a_forest_over_few_clusters_takes_these_alone():
    """What a batch may ask is the same whether the forest has the whole matrix or the clusters that take part."""
    from recallfirst.kernels.ordering import Barriers, Forest

    rng = np.random.default_rng(8)
    barriers, some = Barriers(60), np.sort(rng.choice(60, 12, replace=False))
    for a, b in itertools.combinations(range(60), 2):
        if rng.random() < 0.2:
            barriers.add(a, b)
    small, whole = Forest(barriers, 60, some), Forest(barriers, 60, np.arange(60))
    assert small.bits.shape == (12, 12) and whole.bits.shape == (60, 60)
    for _ in range(200):
        x, y = rng.choice(some, 2, replace=False).tolist()
        free = [f.free(f.number[[x]], f.number[[y]])[0] for f in (small, whole)]
        added = [f.add(int(f.number[x]), int(f.number[y])) for f in (small, whole)]
        assert free[0] == free[1] == added[0] == added[1]
