"""Detection over feature tables: one group a meter, or exact chunks of meters."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from switchscan.config import W1_SIZE, DetectorConfig
from switchscan.operators import detector

OUT = "meter_id int, s long, d boolean, event_s long"
DETAIL = f"{OUT}, section_s long, w2_s long, dbscan_calls long, backward_steps long, resets long"


def _rows(meter: int, w: np.ndarray, x: np.ndarray, have: np.ndarray, cfg: DetectorConfig, start: int = 0, first: int = 0, detail: bool = False) -> pd.DataFrame:
    """Outputs of windows ``w`` from the ``first`` with a feature on; those without (``have`` false) are answered without being appended."""
    own, stats, trace = w[have], {}, [] if detail else None
    steps, _ = detector.run(x, cfg, start, first, stats if detail else None, trace)
    place = np.cumsum(have) - 1  # of each window among those with a feature
    asked = ~have | (place >= first)
    at = np.where(have, place - first, -1)[asked]  # its step
    none = np.iinfo(np.int64).min

    def windows(values: list[int | None]) -> pd.arrays.IntegerArray:
        """Window numbers of positions, null for none, for positions beyond the last, and for windows without a feature."""
        k = np.array([none if v is None or v >= len(own) else v for v in [*values, None]], np.int64)[at]
        return pd.arrays.IntegerArray(own[np.maximum(k, 0)].astype(np.int64) if len(own) else np.zeros(len(k), np.int64), k < 0)

    found = [event is not None for _, event, _, _ in steps]
    frame = pd.DataFrame({
        "meter_id": np.full(len(at), meter, np.int32), "s": w[asked], "d": np.array([*found, False])[at],
        "event_s": windows([None if event is None else event.position(cfg.event_pos) for _, event, _, _ in steps]),
    })
    if detail:
        frame["section_s"] = windows([section for _, _, section, _ in steps])
        frame["w2_s"] = windows([after for _, _, _, after in steps])
        for name in ("dbscan_calls", "backward_steps", "resets"):
            upto = np.array([0, *[t.get(name, 0) for t in trace]], np.int64)
            frame[name] = np.array([*np.diff(upto), 0], np.int64)[at]
    return frame


def _points(pdf: pd.DataFrame, cfg: DetectorConfig) -> tuple[np.ndarray, np.ndarray]:
    raw = pdf[list(cfg.features)].to_numpy(float)
    have = ~np.isnan(raw).any(axis=1)
    return raw[have] / cfg.scale, have


def detect(features: DataFrame, cfg: DetectorConfig = DetectorConfig(), detail: bool = False) -> DataFrame:
    """One output a window, in order within each meter. A meter is one task: see ``detect_chunked`` for long ones."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("w")
        x, have = _points(pdf, cfg)
        return _rows(int(pdf.meter_id.iloc[0]), pdf.w.to_numpy(), x, have, cfg, detail=detail)

    return features.select("meter_id", "w", *cfg.features).groupBy("meter_id").applyInPandas(run, DETAIL if detail else OUT)


def detect_chunked(features: DataFrame, cfg: DetectorConfig = DetectorConfig(), chunk_windows: int = 100_000) -> DataFrame:
    """The same outputs as ``detect``, with chunks of a meter in parallel.

    All the detector carries over a border is how far back W2 begins, at most
    ``max_w2`` features. Each chunk first works out the exit of every possible
    entry (entries merge quickly), a short fold along a meter's chunks then tells
    the true entries, and each chunk runs once from its own. Chunks are cut by
    window number; windows without a feature must be absent from ``features``.
    """
    cols = ["meter_id", "w", *cfg.features]
    size, halo = chunk_windows, cfg.max_w2
    own = F.expr(f"w div {size}")
    # windows without features shift positions, so a chunk's halo is as many features as W2 can hold, however old
    own_rows = features.select(*cols, own.alias("chunk"), F.lit(False).alias("before"))
    rank = F.row_number().over(_latest())
    tails = features.select(*cols, own.alias("home")).withColumn("r", rank).where(F.col("r") <= halo)
    # chunks are ranked among those that exist; a sparse one lets the halo reach over it, at most ``halo`` chunks far
    held = features.select("meter_id", own.alias("home")).groupBy("meter_id", "home").agg(F.count("*").alias("held"))
    held = held.withColumn("upto", F.sum("held").over(_upto())).withColumn("place", F.row_number().over(_upto()))
    later = held.select("meter_id", F.col("home").alias("chunk"), "place", (F.col("upto") - F.col("held")).alias("earlier"))
    nearest = held.select("meter_id", "home", "upto", F.explode(F.sequence(F.col("place") + 1, F.col("place") + halo)).alias("place")).join(later, ["meter_id", "place"])
    nearest = nearest.where(F.col("earlier") - F.col("upto") < halo).select("meter_id", "home", "chunk", (F.col("earlier") - F.col("upto")).alias("gap"))
    reach = tails.join(nearest, ["meter_id", "home"]).where(F.col("r") + F.col("gap") <= halo)
    rows = own_rows.unionByName(reach.select(*cols, "chunk", F.lit(True).alias("before")))

    def table(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("w")
        x, _ = _points(pdf, cfg)
        exits = detector.transitions(x, int(pdf.before.sum()), cfg)
        return pd.DataFrame({"meter_id": [pdf.meter_id.iloc[0]], "chunk": [pdf.chunk.iloc[0]], "exits": [exits]})

    def fold(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("chunk")
        entry, entries = 0, []
        for exits in pdf.exits:
            entries.append(entry)
            entry = int(exits[entry])
        return pd.DataFrame({"meter_id": pdf.meter_id, "chunk": pdf.chunk, "entry": entries})

    exits = rows.groupBy("meter_id", "chunk").applyInPandas(table, "meter_id int, chunk long, exits array<long>")
    entries = exits.groupBy("meter_id").applyInPandas(fold, "meter_id int, chunk long, entry long")

    def outputs(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("w")
        x, have = _points(pdf, cfg)
        first = int(pdf.before.sum())
        return _rows(int(pdf.meter_id.iloc[0]), pdf.w.to_numpy(), x, have, cfg, first - int(pdf.entry.iloc[0]), first)

    return rows.join(entries, ["meter_id", "chunk"]).groupBy("meter_id", "chunk").applyInPandas(outputs, OUT)


def by_tuple(out: DataFrame, size: int = W1_SIZE, origin: int = 0) -> DataFrame:
    """The outputs with the id of a window's last sample in place of its number."""
    last = lambda c: (F.col(c) * size + (origin + size - 1)).alias(c)
    return out.select("meter_id", last("s"), "d", last("event_s"))


def _latest():
    from pyspark.sql import Window as W

    return W.partitionBy("meter_id", "home").orderBy(F.col("w").desc())


def _upto():
    from pyspark.sql import Window as W

    return W.partitionBy("meter_id").orderBy("home")


def delta_detector(features: DataFrame, threshold: float) -> DataFrame:
    """Plain baseline: an event where active power moves by more than ``threshold`` from one window to the next."""
    from pyspark.sql import Window as W

    moved = F.abs(F.col("p") - F.lag("p").over(W.partitionBy("meter_id").orderBy("w")))
    return features.select("meter_id", F.col("w").alias("s"), F.coalesce(moved > threshold, F.lit(False)).alias("d"))
