"""Parameters of the index and of a search."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class IndexParams:
    cells: int = 16
    levels: int = 4
    sub: int = 16
    words: int = 256
    bits: int = 64
    quantizer: str = "norm_explicit"  # norm_explicit | residual | product
    gain: str = "projection"  # projection | norm | none
    zero_word: bool = True
    planes: str = "gauss"  # gauss | sphere | rademacher
    coarse: str = "kmeans"  # kmeans | product2
    sample: int = 100_000
    rounds: int = 10
    seed: int = 42

    def __post_init__(self):
        if self.levels < 1 or self.sub < 1 or not 1 <= self.words <= 256 or self.bits < 1 or self.cells < 1:
            raise ValueError(f"bad index parameters: {self}")
        if self.quantizer not in ("norm_explicit", "residual", "product") or self.gain not in ("projection", "norm", "none"):
            raise ValueError(f"unknown quantizer or gain: {self}")

    @classmethod
    def paper(cls, **changes) -> IndexParams:
        """The defaults for millions of points."""
        return replace(cls(cells=256), **changes)

    @classmethod
    def small(cls, **changes) -> IndexParams:
        """For some ten thousand points and fewer."""
        return replace(cls(words=64), **changes)

    @classmethod
    def short(cls, **changes) -> IndexParams:
        """Weak codes, which put the burden on the hash test."""
        return replace(cls(sub=2, words=32), **changes)


@dataclass(frozen=True)
class CellProbe:
    """Feed only the lists nearest to the plane: this share of all points, about."""

    fraction: float


@dataclass(frozen=True)
class SearchParams:
    k: int = 10
    mode: str = "approx"  # approx | recall | exact
    delta: float = 0.4
    l0: float | None = None
    epsilon: float | None = None
    buckets: str = "lower"  # lower | both
    policy: str = "terminal"  # terminal | every_rung
    stop: str = "dynamic"  # dynamic | fixed
    stop_rung: int | None = None
    seed_size: int = 1000
    seed_rung: int = 0
    cut: str = "frozen"  # frozen | task_local | waves
    waves: int = 4
    probe: object = "safe"  # all | safe | CellProbe
    form: str | None = None  # refine (codes alone, raw vectors for candidates) | packed (both) | staged (rung by rung); None: refine, packed with a moving cut
    strict_text: bool = False  # test only: recall mode without the test on the last rung

    @classmethod
    def published(cls, **changes) -> SearchParams:
        """The published way: the lists nearest to the plane are fed, seeds come from the lists, codes alone are read."""
        return replace(cls(probe=CellProbe(0.16), seed_rung=0), **changes)

    def __post_init__(self):
        if self.mode not in ("approx", "recall", "exact") or self.buckets not in ("lower", "both") or self.policy not in ("terminal", "every_rung"):
            raise ValueError(f"bad search parameters: {self}")
        if self.k < 1 or not 0 < self.delta <= 1 or self.seed_rung not in (0, 1) or self.cut not in ("frozen", "task_local", "waves"):
            raise ValueError(f"bad search parameters: {self}")
        if self.form is None:
            object.__setattr__(self, "form", "refine" if self.cut == "frozen" else "packed")
        if self.form not in ("packed", "refine", "staged") or (self.form != "packed" and self.cut != "frozen"):
            raise ValueError("forms that join raw vectors work with the frozen cut")
        if self.l0 is not None and self.epsilon is not None:
            raise ValueError("give l0 or epsilon, not both")
