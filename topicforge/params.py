"""Parameters of the model and of its execution."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace


@dataclass(frozen=True)
class LdaParams:
    """Hyper-parameters and variants of the samplers.

    alpha: one number for all topics, a number per topic, or None for 50 / k.
    m: proposals a token and phase.  doc_draw, word_draw: how a proposal is drawn
    from counts ('position' picks a member's label, 'alias' uses a table, 'scan'
    a linear search).  start: the phase that comes first.  ck_refresh: whether
    topic totals follow every phase or every iteration.
    """

    k: int
    alpha: float | Sequence[float] | None = None
    beta: float = 0.01
    m: int = 1
    iterations: int = 100
    seed: int = 42
    doc_draw: str = "position"
    word_draw: str = "position"
    smooth_word: bool = True
    bootstrap: str = "doc"
    start: str = "word"
    ck_refresh: str = "phase"
    schedule: str = "two_pass"
    proposals: tuple[str, ...] = ("word", "doc")
    rng: str = "mix64"
    n_samples: int = 1

    def __post_init__(self):
        if self.k < 1 or self.m < 1:
            raise ValueError("k and m must be at least 1")
        if self.beta <= 0 or any(a <= 0 for a in self.alpha_vector):
            raise ValueError("alpha and beta must be positive")
        if len(self.alpha_vector) != self.k:
            raise ValueError("alpha needs one number per topic")
        for name, allowed in (
            ("doc_draw", ("position", "alias", "scan")), ("word_draw", ("position", "alias", "scan")), ("bootstrap", ("doc", "self")),
            ("start", ("word", "doc")), ("ck_refresh", ("phase", "iteration")), ("schedule", ("two_pass", "four_pass")), ("rng", ("mix64", "md5")),
        ):
            if getattr(self, name) not in allowed:
                raise ValueError(f"{name} must be one of {allowed}")
        if not self.proposals or set(self.proposals) - {"word", "doc"}:
            raise ValueError("proposals must name word, doc or both")

    @property
    def alpha_vector(self) -> tuple[float, ...]:
        if self.alpha is None:
            return (50.0 / self.k,) * self.k
        if isinstance(self.alpha, (int, float)):
            return (float(self.alpha),) * self.k
        return tuple(float(a) for a in self.alpha)

    @property
    def symmetric(self) -> bool:
        return len(set(self.alpha_vector)) == 1

    @property
    def alpha_sum(self) -> float:
        return float(sum(self.alpha_vector))

    def but(self, **changes) -> "LdaParams":
        return replace(self, **changes)


def to_map_priors(params: LdaParams) -> tuple[tuple[float, ...], float]:
    """Priors whose posterior mode equals the collapsed predictive: one more than alpha and beta."""
    return tuple(a + 1 for a in params.alpha_vector), params.beta + 1


@dataclass(frozen=True)
class EngineOptions:
    """How a run is carried out; the results do not depend on it.

    strategy: 'kernel' clusters tokens and visits them in Arrow batches, 'join'
    stays in expressions, 'auto' joins the heavy words and visits the rest.
    slices, slicer: into how many slices words are dealt, and how they are balanced;
    without slices a hash deals them.  heavy_rows: words of more tokens than this are never clustered in one task.
    """

    strategy: str = "auto"
    slices: int | None = None
    slicer: str = "greedy"
    heavy_rows: int = 2_000_000
    trace_every: int = 5
    path: str | None = None

    def __post_init__(self):
        if self.strategy not in ("auto", "kernel", "join"):
            raise ValueError("strategy must be auto, kernel or join")
        if self.slicer not in ("greedy", "static", "dynamic"):
            raise ValueError("slicer must be greedy, static or dynamic")
