"""Detector queries over the whole events table, against the kernel run over features computed here."""

import numpy as np
import pytest

from switchscan.config import DetectorConfig
from switchscan.operators import detector
from switchscan.plans.workloads import WORKLOADS

EVENTS = 33
KINDS = ["click", "view", "error", "purchase", "signup"]
AMP = {"click": (20, 0), "view": (35, 60), "error": (60, 120), "purchase": (90, 30), "signup": (140, 90)}


@pytest.fixture(scope="module")
def small(spark, tmp_path_factory):
    rng = np.random.default_rng(5)
    rows = [(i, str(rng.choice(list(AMP))), f'{{"k": {int(rng.integers(100))}}}', int(rng.integers(150))) for i in range(EVENTS)]
    base = str(tmp_path_factory.mktemp("whole"))
    spark.createDataFrame(rows, "event_id long, event_type string, props string, user_id long").coalesce(1).write.parquet(f"{base}/events.parquet")
    suppliers = [(i, KINDS.index(kind) + 5 * (int(p[6:-1]) % 5)) for i, kind, p, _ in rows]
    spark.createDataFrame(suppliers, "s_suppkey long, s_nationkey int").coalesce(1).write.parquet(f"{base}/supplier.parquet")
    return base, rows


def brute(rows, cfg, samples=None):
    """[(s, d, event_s)] with powers of each window in floating point, by the definition of F3 and F4; ``samples`` (w, phases) to use of each window."""
    s = np.arange(1000)
    g = lambda x: np.where(x < 500, x * (500 - x) // 100, -((x - 500) * (1000 - x) // 100))
    flips = [(i * 24 + 12 + int(p[6:-1]) % 5, kind) for i, kind, p, _ in rows]
    x, have, last = [], [], 24 * len(rows) + 24
    for w in range(last):
        c = (50 + 37 * w % 3) * g(s)
        for kind, (amp, shift) in AMP.items():
            c = c + sum(at <= w and k == kind for at, k in flips) % 2 * amp * g((s + 1000 - shift) % 1000)
        v, c = g(s).astype(float), c.astype(float)
        use = np.arange(1000) if samples is None else samples.get(w, np.zeros(0, int))
        if len(use):
            v, c = v[use], c[use]
            p, a = (v * c).mean(), np.sqrt((v * v).mean()) * np.sqrt((c * c).mean())
            x.append((p / cfg.scale, np.sqrt(max(a * a - p * p, 0)) / cfg.scale))
            have.append(w)
    out, _ = detector.run(np.array(x), cfg)
    found = {have[at]: None if e is None else have[e.position(cfg.event_pos)] for at, e, _, _ in out}
    return [(w, found.get(w) is not None, found.get(w)) for w in range(last)], sorted(at for at, _ in flips)


def arrivals(count):
    """Ids in arrival order, by the definition of F5."""
    ids = [i for i in range((24 * count + 24) * 1000) if not (i // 1000 % 97 == 50 or (i // 1000 % 5 == 2 and (7919 * i + 13) % 101 == 0))]
    delay = lambda i: 7919 * (i // 100) % 20001 if 31 * (i // 100) % 37 == 0 else 0
    return sorted(ids, key=lambda i: (i + delay(i), i))


def seen_at(order, k, need=1000):
    """Phases of each window that have arrived when it has enough, or when an id beyond its end by more than k windows is seen."""
    top, where, parts = -1, {}, {}
    last = max(order) // 1000
    nxt = 0
    for i in order:
        top = max(top, i)
        if i // 1000 >= nxt:
            parts.setdefault(i // 1000, []).append(i % 1000)
        while nxt <= last and (len(parts.get(nxt, [])) >= need or top // 1000 > nxt + k):
            where[nxt] = np.array(sorted(parts.pop(nxt, [])), int)
            nxt += 1
    return {**where, **{w: np.array(sorted(p), int) for w, p in parts.items()}}


def test_whole_tables_are_detected(spark, small):
    base, rows = small
    want, truth = brute(rows, DetectorConfig())
    for name in ("q1_detect_events", "q1_detect", "q1_chunked", "q2_late_only"):
        got = [(r.s, r.d, r.event_s) for r in WORKLOADS[name][0](spark, base).orderBy("s").collect()]
        assert got == want, name
    assert len(want) == 24 * EVENTS + 24 and [e for _, d, e in want if d] == truth
    assert WORKLOADS["match_events"][0](spark, base).first().recall == 1


def test_late_samples_with_w2_up_to_its_bound(spark, small):
    """The queries that SQL does not follow: waits, scores, and the curve over all of them."""
    base, rows = small
    order, ref = arrivals(EVENTS), {w: e for w, d, e in brute(rows, DetectorConfig())[0] if d}
    curve = {r.k: r for r in WORKLOADS["tradeoff_curve"][0](spark, base).collect()}
    assert sorted(curve) == list(range(21)) and {r.policy for r in curve.values()} == {"wait"}
    for k in (0, 5):
        want, _ = brute(rows, DetectorConfig(), seen_at(order, k))
        for name in (f"q2_wait{k}", *(["q2_stream"] if k == 5 else [])):
            assert [(r.s, r.d, r.event_s) for r in WORKLOADS[name][0](spark, base).orderBy("s").collect()] == want, name
        found = {w: e for w, d, e in want if d}
        score = sum(max(0, 1 - abs(found[w] - e)) for w, e in ref.items() if w in found) / len(ref)
        assert curve[k].accuracy == pytest.approx(score, abs=1e-6) and curve[k].n == len(want)
        assert WORKLOADS[f"score_accuracy_k{k}"][0](spark, base).first().score == pytest.approx(score, abs=1e-6)
    want, _ = brute(rows, DetectorConfig(), seen_at(order, 20, 900))
    assert [(r.s, r.d, r.event_s) for r in WORKLOADS["q2_fraction"][0](spark, base).orderBy("s").collect()] == want
    assert curve[20].accuracy > curve[0].accuracy and all(curve[k].timeliness >= curve[k + 1].timeliness for k in range(20))


def test_w2_is_emptied_beyond_the_bound(spark):
    begins = [r.w2_s for r in WORKLOADS["q1_cap"][0](spark, "/root/testdata/sf0.01").orderBy("s").collect()]
    assert begins[:203] == [0] * 100 + [101] * 101 + [202] * 2
    assert len(begins) == 500


def test_streams_are_cut_by_size(spark, small, monkeypatch):
    """A micro-batch holds a bounded number of samples, however long the stream."""
    from switchscan.plans import workloads

    base, rows = small
    monkeypatch.setattr(workloads, "BATCH", 100_000)
    want, _ = brute(rows, DetectorConfig())
    assert [(r.s, r.d, r.event_s) for r in WORKLOADS["q1_stream"][0](spark, base).orderBy("s").collect()] == want
