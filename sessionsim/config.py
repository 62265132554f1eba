"""Parameters of the problem, of the search and of generated repositories."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class ProblemParams:
    """Decay of older actions, penalty of a skipped action, and the number of answers. All are constants of a search."""

    beta: float = 0.9
    delta: float = 0.1
    k: int = 12

    def __post_init__(self) -> None:
        if not 0 < self.beta <= 1:
            raise ValueError("beta lies in (0, 1]: scores of prefixes are read off by dividing by its powers")
        if not 0 <= self.delta <= 1:
            raise ValueError("delta lies in [0, 1]")
        if self.k < 1:
            raise ValueError("k is at least 1")

    def cap(self, length: int) -> float:
        """The largest score two sessions can have if the shorter one has `length` actions."""
        return float(length) if self.beta == 1 else (1 - self.beta ** (2 * length)) / (1 - self.beta**2)

    def unseen_gain(self, gap: int, literal_note: bool = False) -> float:
        """What the steps between the last computed one and the new one can have added at most, decayed to the new step.

        `literal_note` takes 0 for beta 1, which loses answers; it is there for a test of just that.
        """
        if self.beta == 1:
            return 0.0 if literal_note else float(gap - 1)
        b2 = self.beta**2
        return (b2 - b2**gap) / (1 - b2)


@dataclass(frozen=True)
class BoundedOptions:
    """Which parts of the filter-and-refine search are on; every choice gives the same answers."""

    use_one: bool = True
    use_two: bool = True
    use_tree: bool = True
    use_early_exit: bool = True
    slack: float = 1e-9


@dataclass(frozen=True)
class GeneratorParams:
    """An artificial repository. Defaults are those of the published experiments where they fit one machine."""

    sessions: int = 10_000
    length_mean: float = 16.0
    length_sd: float = 3.0
    dims: int = 25
    clusters: int = 6_000
    cluster_sd: float = 0.003
    seed_share: float = 0.10
    random_share: float = 0.80
    actions_per_cluster: int = 20
    seed: int = 42
