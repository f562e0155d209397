"""The switch-event detector on a sequence of feature vectors: pure functions, no clock, no chance.

State is where W2 begins. A step appends the next vector, clusters W2, looks for
two steady states with few points out of place (forward), and on a find drops
the oldest vectors while the same event is still found (backward).

``Segments`` keeps which vectors are near each other as one whole number a
vector, a bit for each neighbour, and adds a vector's row when it is first
asked for. A segment is then a mask: counting neighbours, growing clusters and
dropping the oldest vector are operations on whole numbers, and nothing is
measured twice. Stretches in which all vectors stay near each other need no
clustering at all.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from switchscan.config import DetectorConfig


@dataclass(frozen=True)
class Event:
    """Positions are relative to the segment: the transition runs from just after ``last1`` to ``first2``."""

    loss: int
    k1: int
    k2: int
    last1: int
    first2: int

    def shifted(self, by: int) -> "Event":
        return Event(self.loss, self.k1 + by, self.k2 + by, self.last1 + by, self.first2 + by)

    def position(self, how: str) -> int:
        if how == "midpoint":
            return (self.last1 + 1 + self.first2) // 2
        return self.first2 if how == "post_start" else self.last1 + 1


def _admissible(clusters: list[tuple[int, int, int, int]], length: int, cfg: DetectorConfig) -> Event | None:
    """Of clusters (name, first, last, size), the admissible pair with the least (loss, names), if its loss is below the threshold.

    Both clusters fill enough of their own span, and the first ends before the
    second begins. The loss counts points up to the first's end that are not in
    it, and points from the second's start that are not in that.
    """
    found = [c for c in clusters if c[3] >= (1 - cfg.temp_eps) * (c[2] - c[1] + 1)]
    best = None
    for k1, _, last1, n1 in found:
        for k2, first2, _, n2 in found:
            if last1 < first2:
                loss = last1 + 1 - n1 + length - first2 - n2
                if loss < cfg.loss_threshold and (best is None or (loss, k1, k2) < (best.loss, best.k1, best.k2)):
                    best = Event(loss, k1, k2, last1, first2)
    return best


def best_event(label: np.ndarray, cfg: DetectorConfig) -> Event | None:
    """The event of a labelled segment (-1: noise), if any."""
    clusters = []
    for k in np.unique(label[label >= 0]):
        at = np.flatnonzero(label == k)
        clusters.append((int(k), int(at[0]), int(at[-1]), len(at)))
    return _admissible(clusters, len(label), cfg)


class Segments:
    """Events of segments of ``x``, for ends that never go back."""

    def __init__(self, x: np.ndarray, cfg: DetectorConfig, stats: dict | None = None):
        self.x, self.cfg, self.stats = np.ascontiguousarray(x, float), cfg, stats
        self.base = self.upto = 0  # rows of ``near`` are of vectors base to upto - 1; bit k stands for vector base + k
        self.near: list[int] = []
        self.at, self.known = -1, {}  # events of the segments that end at ``at``

    def _near(self, start: int, at: int) -> None:
        """Make ``near`` hold all vectors from ``start`` to ``at``."""
        if start < self.base or at < self.upto - 1 or start >= self.upto or self.upto - self.base > 8 * (self.cfg.max_w2 + 1):
            if start >= self.base and start < self.upto:  # keep what is still in use
                cut = start - self.base
                self.near = [row >> cut for row in self.near[cut:]]
            else:
                self.near, self.upto = [], start
            self.base = start
        eps = self.cfg.eps
        while self.upto <= at:
            k = self.upto
            apart = self.x[max(self.base, k - self.cfg.max_w2) : k + 1] - self.x[k]
            close = np.abs(apart).sum(1) <= eps if self.cfg.metric == "cityblock" else (apart * apart).sum(1) <= eps * eps
            low = max(self.base, k - self.cfg.max_w2) - self.base
            row = int.from_bytes(np.packbits(close, bitorder="little").tobytes(), "little") << low
            own = 1 << (k - self.base)
            for j in (np.flatnonzero(close[:-1]) + low).tolist():
                self.near[j] |= own
            self.near.append(row)
            self.upto += 1

    def event(self, start: int, at: int) -> Event | None:
        """The event of the segment from ``start`` to ``at``, at places relative to ``x``."""
        if at != self.at:
            self.at, self.known = at, {}
        if start in self.known:
            return self.known[start]
        self._near(start, at)
        base, near, least = self.base, self.near, self.cfg.min_pts
        first, stop = start - base, at + 1 - base
        inside = (1 << stop) - (1 << first)
        core = 0
        for i in range(first, stop):
            if (near[i] & inside).bit_count() >= least:
                core |= 1 << i
        left, border, clusters = core, inside & ~core, []
        while left:
            cluster = frontier = left & -left
            name = cluster.bit_length() - 1
            while frontier and cluster != left:
                reach = 0
                while frontier:
                    bit = frontier & -frontier
                    reach |= near[bit.bit_length() - 1]
                    frontier ^= bit
                frontier = reach & left & ~cluster
                cluster |= frontier
            left &= ~cluster
            # a border point joins the least-named cluster in reach
            members, rest = cluster, border
            while rest:
                bit = rest & -rest
                if near[bit.bit_length() - 1] & cluster:
                    members |= bit
                rest ^= bit
            border &= ~members
            low = (members & -members).bit_length() - 1
            clusters.append((name - first, low - first, members.bit_length() - 1 - first, members.bit_count()))
        found = _admissible(clusters, stop - first, self.cfg) if len(clusters) > 1 else None
        found = None if found is None else found.shifted(start)
        self.known[start] = found
        return found

    def _count(self, what: str) -> None:
        if self.stats is not None:
            self.stats[what] = self.stats.get(what, 0) + 1

    def find(self, start: int, at: int) -> tuple[Event | None, int]:
        """(event, start of the section that shows it after the backward pass)."""
        self._count("dbscan_calls")
        event, section = self.event(start, at), start
        while event is not None and self.cfg.backward and section < at:
            self._count("dbscan_calls")
            self._count("backward_steps")
            again = self.event(section + 1, at)
            if again is None or (self.cfg.same_event == "overlap" and not (again.last1 + 1 <= event.first2 and event.last1 + 1 <= again.first2)):
                break
            event, section = again, section + 1
        return event, section

    def after(self, start: int, at: int, event: Event | None) -> int:
        """Where W2 begins after position ``at``."""
        if event is not None:
            return event.first2 if self.cfg.after_event == "keep_post" else at + 1
        if at + 1 - start > self.cfg.max_w2:
            self._count("resets")
            return at + 1
        return start

    def quiet_until(self, start: int, stop: int) -> int:
        """The first position before ``stop`` at which some vectors from ``start`` on are not near each other; ``stop`` if there is none.

        Looks no further than W2 can reach.
        """
        part = self.x[start : min(stop, start + self.cfg.max_w2 + 1)]
        spread = np.maximum.accumulate(part, axis=0) - np.minimum.accumulate(part, axis=0)
        if self.cfg.metric == "cityblock":
            wide = spread.sum(1) > self.cfg.eps * (1 - 1e-12)
        else:
            wide = (spread * spread).sum(1) > self.cfg.eps**2 * (1 - 1e-12)
        some = int(wide.argmax())
        return start + some if wide[some] else start + len(part)


def step(x: np.ndarray, start: int, at: int, cfg: DetectorConfig, stats: dict | None = None) -> tuple[int, Event | None, int]:
    """(start of W2 after position ``at``, event in positions of ``x``, start of the section that shows it)."""
    s = Segments(x, cfg, stats)
    event, section = (None, start) if s.quiet_until(start, at + 1) > at else s.find(start, at)
    return s.after(start, at, event), event, section


def run(x: np.ndarray, cfg: DetectorConfig, start: int = 0, first: int = 0, stats: dict | None = None, trace: list | None = None) -> tuple[list[tuple[int, Event | None, int, int]], int]:
    """[(position, event, section start, W2 start after)] for positions from ``first``, and the last start.

    ``trace`` gets a copy of ``stats`` after each position.
    """
    s, out, at = Segments(x, cfg, stats), [], first

    def put(event: Event | None, section: int, after: int) -> None:
        nonlocal at
        out.append((at, event, section, after))
        if trace is not None:
            trace.append(dict(stats or {}))
        at += 1

    while at < len(x):
        quiet, before = s.quiet_until(start, len(x)), start
        while at < quiet and start == before:  # no event; W2 is emptied where it is full
            start = s.after(before, at, None)
            put(None, before, start)
        while start == before and at < len(x):  # as long as W2 begins where it did, it stays unquiet
            event, section = s.find(before, at)
            start = s.after(before, at, event)
            put(event, section, start)
    return out, start


def transitions(x: np.ndarray, halo: int, cfg: DetectorConfig) -> list[int]:
    """For a chunk whose first ``halo`` points precede it: exit state of each entry state.

    A state is how many points before the border W2 begins (0: W2 is empty).
    Entry states that reach the same start at some point go on as one, and all
    of them share what is known of the segments that end at a point.
    """
    s = Segments(x, cfg)
    groups = {halo - e: [e] for e in range(halo + 1)}
    quiet = {start: s.quiet_until(start, len(x)) for start in groups if start < len(x)}
    at = halo
    while at < len(x) and len(groups) > 1:
        merged: dict[int, list[int]] = {}
        for start in sorted(groups):
            event = None if at < quiet[start] else s.find(start, at)[0]
            after = s.after(start, at, event)
            merged.setdefault(after, []).extend(groups[start])
            if after not in quiet and after < len(x):
                quiet[after] = s.quiet_until(after, len(x))
        groups = merged
        at += 1
    out = [0] * (halo + 1)
    for start, entries in groups.items():
        if at < len(x):
            start = run(x, cfg, start, at)[1]
        for e in entries:
            out[e] = len(x) - start
    return out
