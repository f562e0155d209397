"""Queries 1 and 2 on live streams: one state a meter, answers independent of how the stream is cut.

Samples come as (meter_id, i, v, c, pos). A meter's state holds the frontier,
the sums of its open windows (at most the policy's bound and those beyond it),
the features of W2 (at most max_w2 + 1) and, for WaitQuantile, k + 1 counts of
lateness for each step of the horizon. Answers go out in window order,
once each. A row with a null id ends a meter's stream: what is left is answered.
"""

from __future__ import annotations

import json
import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from switchscan.config import DetectorConfig, FeatureConfig, WaitFraction, WaitK, WaitQuantile
from switchscan.operators import detector

SAMPLES = "meter_id int, i long, v double, c double, pos long"
OUT = "meter_id int, s long, d boolean, event_s long, frontier long"


class LiveMeter:
    """The state of one meter, and what it answers."""

    def __init__(self, policy, cfg: DetectorConfig, features: FeatureConfig, late: str = "drop", state: str | None = None):
        self.policy, self.cfg, self.size, self.late, self.nominal = policy, cfg, features.size, late, features.divisor == "nominal"
        self.origin = features.origin
        s = json.loads(state) if state else {}
        self.frontier, self.next_w, self.begun = s.get("frontier", -1), s.get("next_w"), s.get("begun", False)
        self.sums: dict[int, list[float]] = {int(k): v for k, v in s.get("sums", {}).items()}
        self.feats: list[list] = s.get("feats", [])  # [window, sums] of W2, oldest first
        self.dropped = s.get("dropped", 0)
        self.seen, self.passed = s.get("seen", 0), s.get("passed", -1)  # arrivals, and the last window that the bound has passed
        self.steps: dict[int, list[int]] = {int(k): v for k, v in s.get("steps", {}).items()}  # WaitQuantile: lateness counts a step

    def state(self) -> str:
        return json.dumps({"version": 2, "frontier": self.frontier, "next_w": self.next_w, "begun": self.begun, "sums": self.sums, "feats": self.feats, "dropped": self.dropped, "seen": self.seen, "passed": self.passed, "steps": self.steps})

    def _vector(self, sums: list[float]) -> list[float]:
        n, svc, svv, scc = sums
        n = self.size if self.nominal else n
        p, s = svc / n, math.sqrt(svv / n) * math.sqrt(scc / n)
        value = {"p": p, "s": s, "q": math.sqrt(max(s * s - p * p, 0.0))}
        return [value[c] / self.cfg.scale for c in self.cfg.features]

    def _add(self, w: np.ndarray, v: np.ndarray, c: np.ndarray) -> None:
        for k in np.unique(w):
            at = w == k
            x, y = v[at], c[at]
            new = [float(at.sum()), float(x @ y), float(x @ x), float(y @ y)]
            k = int(k)
            if not self.begun or k >= self.next_w:
                old = self.sums.get(k)
                self.sums[k] = [a + b for a, b in zip(old, new)] if old else new
            else:
                own = next((f for f in self.feats if f[0] == k), None) if self.late == "repair" else None
                if own is not None:
                    own[1] = [a + b for a, b in zip(own[1], new)]
                else:
                    self.dropped += int(new[0])

    def _answer(self) -> tuple:
        w, event_s = self.next_w, None
        sums = self.sums.pop(w, None)
        if sums:
            self.feats.append([w, sums])
            x = np.array([self._vector(f[1]) for f in self.feats])
            start, event, _ = detector.step(x, 0, len(x) - 1, self.cfg)
            if event is not None:
                event_s = self.feats[event.position(self.cfg.event_pos)][0]
            self.feats = self.feats[start:]
        self.next_w = w + 1
        return w, event_s is not None, event_s, self.frontier + self.origin

    def _waits(self, i: np.ndarray, ahead: np.ndarray, pos: np.ndarray) -> np.ndarray:
        """Windows to wait at each arrival: by the quantile of lateness over the steps before its own."""
        k, step = self.policy.k, pos // self.size
        late, out = np.minimum((ahead - i + self.size - 1) // self.size, k), np.empty(len(i), np.int64)
        horizon = max(self.policy.horizon // self.size, 1)
        edges = np.flatnonzero(np.diff(step, prepend=step[0] - 1))
        for a, b in zip(edges, [*edges[1:], len(i)]):
            now = int(step[a])
            # the steps that a batch replay counts: the last ones with arrivals
            recent = sorted(s for s in self.steps if s < now)[-horizon:]
            self.steps = {s: n for s, n in self.steps.items() if s in recent or s >= now}
            upto = np.cumsum(np.sum([self.steps[s] for s in recent], axis=0)) if recent else np.zeros(k + 1, np.int64)
            out[a:b] = int((upto < self.policy.q * upto[-1]).sum())
            counted = np.bincount(late[a:b], minlength=k + 1) + np.array(self.steps.get(now, [0] * (k + 1)))
            self.steps[now] = [int(n) for n in counted]
        return out

    def push(self, i: np.ndarray, v: np.ndarray, c: np.ndarray, pos: np.ndarray | None = None) -> list[tuple]:
        """Samples in arrival order, their positions counted on where they aren't given; returns (s, d, event_s, frontier at the answer)."""
        if len(i) == 0:
            return []
        i = i - self.origin
        w, out, at = i // self.size, [], 0
        ahead = np.maximum.accumulate(np.maximum(i, self.frontier))
        wait = self._waits(i, ahead, np.arange(self.seen, self.seen + len(i)) if pos is None else pos) if isinstance(self.policy, WaitQuantile) else self.policy.k
        # windows below it are due; it never goes back when a quantile grows
        past = np.maximum.accumulate(np.maximum(ahead // self.size - wait - 1, self.passed))
        self.seen = self.seen + len(i) if pos is None else int(pos[-1]) + 1
        need = math.ceil(self.policy.theta * self.size) if isinstance(self.policy, WaitFraction) else self.size
        while True:
            if self.begun:
                ready = self._ready(self.next_w, w, past, at, need)
            else:  # the first answer is for the least window seen when it is ready
                ready = len(i)
                least = np.minimum.accumulate(w[at:] if self.next_w is None else np.minimum(w[at:], self.next_w))
                edges = at + np.flatnonzero(np.diff(least, prepend=least[0] - 1)) if len(least) else []
                for a, b in zip(edges, [*edges[1:], len(i)]):
                    ready = max(self._ready(int(least[a - at]), w, past, at, need), a)
                    if ready < b:
                        self.begun, self.next_w = True, int(least[a - at])
                        break
                    ready = len(i)
                if not self.begun and len(least):
                    self.next_w = int(least[-1])
            if ready >= len(i):
                break
            if ready >= at:
                self._add(w[at : ready + 1], v[at : ready + 1], c[at : ready + 1])
                self.frontier, self.passed, at = int(ahead[ready]), int(past[ready]), ready + 1
            out.append(self._answer())
        if at < len(i):
            self._add(w[at:], v[at:], c[at:])
            self.frontier, self.passed = int(ahead[-1]), int(past[-1])
        return out

    def _ready(self, window: int, w: np.ndarray, past: np.ndarray, at: int, need: int) -> int:
        """The place from ``at`` on at which a window is due: when it has enough samples, or the bound has passed it."""
        have = self.sums.get(window, [0])[0]
        bound = int(np.searchsorted(past, window)) if self.passed < window else at - 1
        if have >= need:
            return min(at - 1, bound)
        own = np.flatnonzero(w[at:bound] == window)  # what comes beyond the bound is not looked through
        return at + int(own[int(need - have) - 1]) if len(own) + have >= need else bound

    def finish(self) -> list[tuple]:
        """The end of the stream: all that is left is due."""
        if self.next_w is None:
            return []
        self.begun = True
        return [self._answer() for _ in range(self.next_w, self.frontier // self.size + 1)]


def detect_disordered_stream(
    samples: DataFrame, policy=WaitK(), cfg: DetectorConfig = DetectorConfig(), features: FeatureConfig = FeatureConfig(by="id"), late: str = "drop", idle_ms: int | None = None
) -> DataFrame:
    """Streaming outputs (meter_id, s, d, event_s, frontier). A meter that sends nothing for ``idle_ms`` ends as if its stream did."""

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        meter = LiveMeter(policy, cfg, features, late, state.get[0] if state.exists else None)
        if state.hasTimedOut:
            out, ended = meter.finish(), True
        else:
            rows = pd.concat(list(frames)).sort_values("pos", na_position="last", kind="stable")
            own = rows[rows.i.notna()]
            out = meter.push(own.i.to_numpy(np.int64), own.v.to_numpy(float), own.c.to_numpy(float), own.pos.to_numpy(np.int64) if own.pos.notna().all() else None)
            ended = len(own) < len(rows)
            out += meter.finish() if ended else []
        if ended:
            state.remove()
        else:
            state.update((meter.state(),))
            if idle_ms is not None:
                state.setTimeoutDuration(idle_ms)
        if not out:
            return
        frame = pd.DataFrame(out, columns=["s", "d", "event_s", "frontier"])
        frame["event_s"] = frame["event_s"].astype("Int64")
        frame.insert(0, "meter_id", np.int32(key[0]))
        yield frame

    timeout = GroupStateTimeout.NoTimeout if idle_ms is None else GroupStateTimeout.ProcessingTimeTimeout
    return samples.select("meter_id", "i", "v", "c", "pos").groupBy("meter_id").applyInPandasWithState(run, OUT, "state string", "append", timeout)


def detect_stream(samples: DataFrame, cfg: DetectorConfig = DetectorConfig(), features: FeatureConfig = FeatureConfig()) -> DataFrame:
    """In-order streams: a window is answered as soon as it is full, or skipped over."""
    return detect_disordered_stream(samples, WaitK(0), cfg, features)


def windowed_power(samples: DataFrame, width: str = "20 milliseconds", slide: str | None = None, wait: str = "400 milliseconds") -> DataFrame:
    """Sums by event-time window (column ``ts``) behind a watermark, for monitoring beside the detector."""
    from pyspark.sql import functions as F

    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return samples.withWatermark("ts", wait).groupBy("meter_id", window.alias("win")).agg(F.count("*").alias("n"), F.sum(F.col("v") * F.col("c")).alias("svc"))


def bursts(events: DataFrame, gap: str = "1 second", wait: str = "400 milliseconds") -> DataFrame:
    """Sessions of samples without a pause of ``gap``."""
    from pyspark.sql import functions as F

    return events.withWatermark("ts", wait).groupBy("meter_id", F.session_window("ts", gap).alias("win")).agg(F.count("*").alias("n"))


def distinct_samples(samples: DataFrame, wait: str = "400 milliseconds") -> DataFrame:
    """Repeated deliveries of a sample dropped, with state bounded by the watermark."""
    return samples.withWatermark("ts", wait).dropDuplicatesWithinWatermark(["meter_id", "i"])
