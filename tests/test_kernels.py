import itertools
import random

import numpy as np
import pytest

from strataset.functions import beta, kernels, weights
from strataset.plans.simulate import simulate, update_batch


def test_local_sets_of_two_tasks():
    a, b = kernels.BottomK(2), kernels.BottomK(2)
    for t, ws in ((a, (.5, .9, .1)), (b, (.7, .6, .2))):
        for w in ws:
            t.offer(w, None)
    assert (a.max(), b.max()) == (.5, .6)
    assert [w for w, _ in a.merge(b).items()] == [.1, .2]


def test_fold_and_replacement():
    t = kernels.TripleList()
    t.replace(1, [(.4, 3), (.5, 2)])
    t.replace(2, [(.2, 3), (.45, 2)])
    assert t.threshold(5) == .4
    t.replace(2, [(.1, 2), (.3, 3)])
    assert t.threshold(5) == .3


def test_cut_off_anchors():
    q = beta.cutoff(10_000, 100, .01)
    assert q == pytest.approx(.01245619, abs=1e-8)
    assert beta.expected_false_positives(10_000, 100, q) == pytest.approx(24.6017, abs=1e-3)
    assert beta.cutoff(600, 10, .01) == pytest.approx(.031050, abs=1e-6)
    assert beta.cutoff(5, 10, .01) == 1.0
    assert all(beta.betainc(10, n - 9, .1) <= beta.betainc(10, n - 8, .1) for n in range(20, 200))


def test_inserts_theory():
    assert kernels.expected_inserts(2000, 10) == pytest.approx(62.494, abs=1e-3)
    for k in (1, 2, 3):
        runs = [sum(kernels.BottomK.offer(b, w, None) for w in p) for p in itertools.permutations(range(6)) for b in [kernels.BottomK(k)]]
        assert np.mean(runs) == pytest.approx(kernels.expected_inserts(6, k))
    b = kernels.BottomK(3)
    assert sum(b.offer(w, None) for w in range(50)) == 3
    b = kernels.BottomK(3)
    assert sum(b.offer(-w, None) for w in range(50)) == 50


def test_histogram_bins():
    assert [c for _, c in kernels.equi_depth(range(10), 4)] == [3, 3, 3, 1]
    assert [t for t, _ in kernels.equi_depth(range(10), 4)] == [2, 5, 8, 9]


def test_streams_of_splits():
    assert (weights.substream(3, 1, 100) == weights.substream(3, 1, 100)).all()
    assert not np.isin(weights.substream(3, 1, 1000), weights.substream(3, 2, 1000)).any()


def test_quota_sums_and_is_unbiased():
    draws = [kernels.draw_quota([10, 30, 60], 20, s) for s in range(2000)]
    assert {sum(d) for d in draws} == {20}
    assert np.mean(draws, axis=0) == pytest.approx([2, 6, 12], abs=.15)


@pytest.mark.parametrize("seed", range(20))
def test_simulator_is_exact_under_any_schedule(seed):
    r = random.Random(seed)
    tasks = [[r.random() for _ in range(r.randrange(0, 200))] for _ in range(5)]
    k, all_ws = 10, sorted(w for t in tasks for w in t)
    got = simulate(tasks, k, bins=r.choice([1, 2, 10]), batch=r.randrange(1, 40), push=r.random() < .5)
    assert got["answer"] == all_ws[:k]
    cuts = [c for _, _, c in got["trace"]]
    assert cuts == sorted(cuts, reverse=True)
    assert all(c >= all_ws[k - 1] for c in cuts)
    assert got["shipped"] <= sum(min(k, len(t)) for t in tasks)


def test_update_batch():
    assert update_batch(500_000, 90_000) == pytest.approx(27.8, abs=.1)
