"""Parameters of scene detection and the policies that end recursion."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class Fixed:
    """A new shot where successive overlap falls under threshold."""

    threshold: float = 0.7


@dataclass(frozen=True)
class Adaptive:
    """A new shot where overlap falls under mean - k * deviation of the film, or of the span frames on either side."""

    k: float = 2.0
    span: int | None = None


@dataclass(frozen=True)
class LocalMin:
    """A new shot where overlap is under threshold and the least within radius frames: one for each transition."""

    radius: int = 5
    threshold: float = 0.7


@dataclass(frozen=True)
class Structureless:
    """Split while the best score is below 1, what a graph of equal weights can never reach."""

    limit: float = 1.0


@dataclass(frozen=True)
class Ceiling:
    """Split while the best score is below a given one."""

    limit: float = 0.8


@dataclass(frozen=True)
class Scenes:
    """Best-first: of all open segments of a film split the one of the lowest score, until there are count scenes."""

    count: int


@dataclass(frozen=True)
class DecayNull:
    """Split while the best score is below that of the same split when every pair is as alike as the film's mean pair."""


@dataclass(frozen=True)
class SceneParams:
    d: float = 20.0
    min_frames: int = 10
    bins: tuple[int, int, int] = (8, 4, 4)
    keyframes: str = "middle"  # middle, ends, stride, greedy
    kf_threshold: float = 0.85
    kf_max: int | None = None
    kf_stride: int = 10
    rule: object = field(default_factory=Fixed)
    stop: object = field(default_factory=Structureless)
    criterion: str = "ncut"  # ncut, mincut, avgcut, minmax
    self_loops: bool = False
    scope: str = "segment"  # or film: what the association is taken with
    decay: str = "gauss"  # linear, laplace, none
    sigma: str = "population"  # or sample
    sigma_min: float = 1.0
    activity_norm: str = "transitions"  # or frames
    channels: tuple[str, ...] = ("colour", "activity")
    weights: tuple[float, ...] = (1.0, 1.0)
    pair_rule: str = "max"  # mean, middle
    extra: tuple[tuple[str, float], ...] = ()  # further channels: (numeric column of shots, weight), alike by 2 min / sum
    mode: str = "band"  # or dense: all pairs of a film
    eps: float = 1e-9
    min_shots: int = 1
    min_seconds: float = 0.0
    max_depth: int = 64
    tolerance_s: float = 30.0
    window: str = "either"  # or centred: half on either side
    fps: float = 29.97
