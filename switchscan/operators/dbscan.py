"""Density clustering of small ordered point sets."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

#: Points of a strip, and distances' coordinates held at once.
ROWS, CELLS = 128, 4_000_000


def neighbours(x: np.ndarray, eps: float, metric: str = "euclid") -> np.ndarray:
    """Boolean matrix of points at most ``eps`` apart; a point is its own neighbour."""
    apart = x[:, None, :] - x[None, :, :]
    if metric == "cityblock":
        return np.abs(apart).sum(2) <= eps
    return (apart * apart).sum(2) <= eps * eps


def labels_of(near: np.ndarray, min_pts: int) -> np.ndarray:
    """A cluster is named by its least core index; a border point joins the least-named cluster in reach; noise is -1."""
    core = near.sum(1) >= min_pts
    out = np.full(len(near), -1)
    links = near & core[None, :] & core[:, None]
    for i in np.flatnonzero(core):
        if out[i] >= 0:
            continue
        reach, before = links[i], 0
        while (now := int(reach.sum())) != before:
            before = now
            reach = links[reach].any(0)
        out[reach] = i
    for i in np.flatnonzero(~core & (near & core[None, :]).any(1)):
        out[i] = out[near[i] & core].min()
    return out


def _strips(x: np.ndarray, key: np.ndarray, eps: float, metric: str) -> Iterator[tuple[int, int, np.ndarray]]:
    """(first row, first other, boolean matrix) of points sorted by the coordinate ``key``: some rows against all that are within ``eps`` in it."""
    reach = eps + 1e-9 * (eps + np.abs(np.nan_to_num(key)))
    low, high = np.searchsorted(key, key - reach, "left"), np.searchsorted(key, key + reach, "right")
    for a in range(0, len(x), ROWS):
        b = min(a + ROWS, len(x))
        lo, hi = int(low[a:b].min()), int(high[a:b].max())
        near, step = np.zeros((b - a, hi - lo), bool), max(CELLS // (x.shape[1] * ROWS), 1)
        for c in range(lo, hi, step):
            apart = x[a:b, None, :] - x[None, c : min(c + step, hi), :]
            near[:, c - lo : c - lo + step] = np.abs(apart).sum(2) <= eps if metric == "cityblock" else (apart * apart).sum(2) <= eps * eps
        yield a, lo, near


def labels(x: np.ndarray, eps: float, min_pts: int, metric: str = "euclid") -> np.ndarray:
    """As ``labels_of``, without a matrix of all points.

    Equal points are one with a count. The others are sorted by the coordinate
    that spreads most, and strips of them meet those near them in it, first to
    count neighbours, then to join each core with the cores before it, and last
    for border points.
    """
    x = np.asarray(x, float)
    if not len(x):
        return np.zeros(0, int)
    points, first, place, times = np.unique(x.reshape(len(x), -1), axis=0, return_index=True, return_inverse=True, return_counts=True)
    key = points[:, int(np.ptp(np.where(np.isfinite(points), points, 0.0), axis=0).argmax())]
    order = np.argsort(key, kind="stable")
    points, key, first, times = points[order], key[order], first[order], times[order]
    strips = lambda: _strips(points, key, eps, metric)
    core = np.concatenate([near @ times[lo : lo + near.shape[1]] >= min_pts for _, lo, near in strips()])
    root = np.full(len(points), -1)
    for a, lo, near in strips():
        for i in np.flatnonzero(core[a : a + len(near)]) + a:
            before = np.flatnonzero(near[i - a, : max(i - lo, 0)]) + lo
            roots = np.unique(root[before[core[before]]])
            root[i] = roots[0] if len(roots) else i
            for other in roots[1:]:
                root[root == other] = roots[0]
    none = len(x)
    least = np.full(len(points), none)
    np.minimum.at(least, root[core], first[core])
    name = np.where(core, least[root], none)
    out = name.copy()
    for a, lo, near in strips():
        edge = np.flatnonzero(~core[a : a + len(near)])
        if len(edge) and near.shape[1]:
            out[a + edge] = np.where(near[edge], name[lo : lo + near.shape[1]], none).min(1)
    found = np.empty(len(out), int)
    found[order] = np.where(out == none, -1, out)
    return found[place.ravel()]


def cluster_groups(df: DataFrame, by: str, order: str, cols: list[str], eps: float, min_pts: int, metric: str = "euclid") -> DataFrame:
    """(by, order, label) with groups clustered apart; a label is the order value's ordinal of the cluster's least core. Groups must fit one task."""
    kinds = {f.name: f.dataType.simpleString() for f in df.schema}

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(order, kind="stable")
        flat = [np.asarray(v, float).ravel() for v in zip(*[pdf[c] for c in cols])] if len(cols) > 1 else [np.atleast_1d(np.asarray(v, float)) for v in pdf[cols[0]]]
        return pd.DataFrame({by: pdf[by], order: pdf[order], "label": labels(np.stack(flat), eps, min_pts, metric)})

    return df.select(by, order, *cols).groupBy(by).applyInPandas(run, f"{by} {kinds[by]}, {order} {kinds[order]}, label long")
