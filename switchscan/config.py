"""Parameters. Values without a comment are the engine's own choice."""

from __future__ import annotations

from dataclasses import dataclass

SAMPLE_RATE_HZ = 50_000  # fixed by the task
MAINS_HZ = 50  # fixed by the task
W1_SIZE = 1000  # fixed by the task: one mains period of samples
MAX_W2 = 100  # fixed by the task: W2 is emptied beyond so many elements without an event
MAX_DELAY_WINDOWS = 20  # fixed by the task: bound of late arrivals
SCORE_SCALE = 1000.0  # fixed by the task
BATCH_ROWS = 1000  # fixed by the task: samples of one request


@dataclass(frozen=True)
class FeatureConfig:
    size: int = W1_SIZE
    origin: int = 0
    by: str = "count"  # count | id | numbered | time
    tail: str = "drop"  # drop | emit
    divisor: str = "observed"  # observed | nominal
    empty: str = "skip"  # skip | carry
    least: int = 1  # samples that a window needs to have a feature
    impute: str = "none"  # none | phase
    repeats: str = "count"  # count | drop: samples that are delivered again


@dataclass(frozen=True)
class DetectorConfig:
    eps: float = 5.0
    min_pts: int = 3
    features: tuple[str, ...] = ("p", "q")
    scale: float = 208_000.0
    metric: str = "euclid"  # euclid | cityblock
    temp_eps: float = 0.2
    loss_threshold: float = 5.0
    backward: bool = True
    same_event: str = "overlap"  # overlap | any
    after_event: str = "keep_post"  # keep_post | clear
    event_pos: str = "transition_start"  # transition_start | midpoint | post_start
    max_w2: int = MAX_W2


@dataclass(frozen=True)
class WaitK:
    """Answer when a window is complete, or once an id beyond its end by more than k windows has been seen."""

    k: int = MAX_DELAY_WINDOWS


@dataclass(frozen=True)
class WaitFraction:
    """Answer at this share of a window's samples, or at the bound of WaitK."""

    theta: float = 0.9
    k: int = MAX_DELAY_WINDOWS


@dataclass(frozen=True)
class WaitQuantile:
    """WaitK with k from a quantile of the lateness of the last ``horizon`` samples."""

    q: float = 0.99
    horizon: int = 20_000
    k: int = MAX_DELAY_WINDOWS


@dataclass(frozen=True)
class ScoreConfig:
    timeliness: str = "clamped"  # clamped | literal
    accuracy: str = "event_offset"  # event_offset | printed
    unit: str = "tuple"  # tuple | window
    scale: float = SCORE_SCALE
    size: int = W1_SIZE
