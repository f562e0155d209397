"""The kernel: label strings, clustering against a plain closure, invariants, chunks."""

from dataclasses import replace

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from switchscan.config import DetectorConfig
from switchscan.operators import detector
from switchscan.operators.dbscan import labels, labels_of, neighbours

CFG = DetectorConfig(temp_eps=0.2, loss_threshold=10)


def of(text: str) -> np.ndarray:
    names: dict[str, int] = {}
    return np.array([-1 if ch == "." else names.setdefault(ch, k) for k, ch in enumerate(text)])


@pytest.mark.parametrize(
    ("text", "loss", "last1", "first2"),
    [("AAABBB", 0, 2, 3), ("AAA..BBB", 0, 2, 5), ("AAAAA.ABBB", 1, 6, 7), ("AAABBBCCC", 0, 2, 6), ("AA.ABBB", None, None, None), ("ABABAB", None, None, None), ("AAA", None, None, None), ("AAABBBAAA", None, None, None)],
)
def test_label_strings(text, loss, last1, first2):
    event = detector.best_event(of(text), CFG)
    assert (None if event is None else (event.loss, event.last1, event.first2)) == (None if loss is None else (loss, last1, first2))


def naive(x, eps, min_pts):
    n = len(x)
    near = [[j for j in range(n) if sum((x[i] - x[j]) ** 2) <= eps * eps] for i in range(n)]
    core = [len(v) >= min_pts for v in near]
    out = [-1] * n
    for i in range(n):
        if core[i] and out[i] < 0:
            todo = [i]
            while todo:
                k = todo.pop()
                if out[k] < 0:
                    out[k] = i
                    todo += [j for j in near[k] if core[j]]
    return [out[i] if core[i] else min((out[j] for j in near[i] if core[j]), default=-1) for i in range(n)]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 12), st.integers(0, 4)), max_size=40), st.integers(1, 4))
def test_dbscan_is_the_closure(points, min_pts):
    x = np.array(points, float).reshape(-1, 2)
    assert labels(x, 1.5, min_pts).tolist() == naive(x, 1.5, min_pts)
    assert labels(x + 1000.0, 1.5, min_pts).tolist() == labels(x, 1.5, min_pts).tolist()


def test_dbscan_of_many_points_in_bounded_memory():
    import resource

    rng = np.random.default_rng(3)
    x = np.round(np.column_stack([rng.integers(1, 50, 2_000), rng.uniform(900, 1400, 2_000)]), 1)
    for metric in ("euclid", "cityblock"):
        want = labels_of(neighbours(x, 3.0, metric), 3)
        assert labels(x, 3.0, 3, metric).tolist() == want.tolist() and len(set(want.tolist())) > 5
    many = np.column_stack([rng.integers(1, 50, 40_000), rng.uniform(900, 2000, 40_000)])  # a matrix of all would take 25 GB
    before = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss
    found = labels(np.concatenate([many, many]), 1.0, 4)
    assert found[:40_000].tolist() == found[40_000:].tolist() and found.min() == -1
    assert resource.getrusage(resource.RUSAGE_SELF).ru_maxrss - before < 400_000


def test_dbscan_extremes():
    x = np.arange(10.0)[:, None]
    assert set(labels(x, 1e9, 3)) == {0}
    assert set(labels(x, 1e9, 11)) == {-1}
    assert len(labels(np.zeros((0, 2)), 1.0, 1)) == 0


def steps(levels, length, seed=0):
    rng = np.random.default_rng(seed)
    return np.concatenate([np.stack([np.full(length, v), np.full(length, v / 2)], 1) + rng.uniform(-1, 1, (length, 2)) for v in levels])


@pytest.mark.parametrize("cfg", [DetectorConfig(scale=1), DetectorConfig(scale=1, after_event="clear"), DetectorConfig(scale=1, backward=False), DetectorConfig(scale=1, same_event="any")])
def test_steps_are_found_where_they_are(cfg):
    x = steps([0, 40, 10, 90], 30)
    out, _ = detector.run(x, cfg)
    assert [e.position("transition_start") for _, e, _, _ in out if e] == [30, 60, 90]
    for at, event, section, start in out:
        assert start <= at + 1 and at + 1 - start <= cfg.max_w2
        if event:
            assert section <= event.last1 < event.first2 <= at


def test_cap_empties_every_101_windows():
    x = steps([0], 330)
    stats: dict = {}
    out, _ = detector.run(x, DetectorConfig(scale=1), stats=stats)
    assert stats["resets"] == 3
    assert [at for at, _, _, start in out if start == at + 1] == [100, 201, 302]


@pytest.mark.parametrize("after", ["keep_post", "clear"])
def test_transition_table_gives_the_true_exits(after):
    cfg = DetectorConfig(scale=1, after_event=after)
    x = np.concatenate([steps([0, 40, 0, 90, 20], 37, 3), steps([60], 130, 4), steps([0, 30], 25, 5)])
    for border in (100, 150, 230):
        _, start = detector.run(x[:border], cfg)
        exits = detector.transitions(x[border - 100 : border + 60], 100, cfg)
        _, after_all = detector.run(x[: border + 60], cfg)
        assert exits[border - start] == border + 60 - after_all


def test_forward_only_sees_the_same_events_from_longer_sections():
    x = steps([0, 50, 0, 70], 40, 7)
    both, _ = detector.run(x, DetectorConfig(scale=1))
    ahead, _ = detector.run(x, replace(DetectorConfig(scale=1), backward=False))
    assert [(at, e.position("transition_start")) for at, e, _, _ in both if e] == [(at, e.position("transition_start")) for at, e, _, _ in ahead if e]
    assert all(a[2] >= b[2] for a, b in zip(both, ahead) if a[1])
