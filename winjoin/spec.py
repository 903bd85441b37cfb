"""Declarations of windows, predicates and workloads."""

from __future__ import annotations

from dataclasses import dataclass

STRUCTURES = ("N", "H", "B", "T")  # scan buffer, chained hash, B+tree, T-tree


def _positive(**values: float) -> None:
    for name, v in values.items():
        if v is None or v <= 0:
            raise ValueError(f"{name} must be positive, not {v}")


@dataclass(frozen=True)
class PhysicalWindow:
    """The last n_a tuples of A and n_b tuples of B."""

    n_a: int
    n_b: int

    def __post_init__(self):
        _positive(n_a=self.n_a, n_b=self.n_b)


@dataclass(frozen=True)
class LogicalWindow:
    """Tuples of the last t_a (A) and t_b (B) microseconds, half-open."""

    t_a: int
    t_b: int

    def __post_init__(self):
        _positive(t_a=self.t_a, t_b=self.t_b)


@dataclass(frozen=True)
class WithinTime:
    """Pairs at most t microseconds apart."""

    t: int

    def __post_init__(self):
        _positive(t=self.t)


@dataclass(frozen=True)
class WithinArrivals:
    """Pairs at most n arrivals of the merged streams apart."""

    n: int

    def __post_init__(self):
        _positive(n=self.n)


@dataclass(frozen=True)
class WindowPair:
    """One kind for window A, another for window B; each a window from above."""

    a: PhysicalWindow | LogicalWindow
    b: PhysicalWindow | LogicalWindow


Window = PhysicalWindow | LogicalWindow | WithinTime | WithinArrivals | WindowPair


@dataclass(frozen=True)
class Equal:
    pass


@dataclass(frozen=True)
class Theta:
    """Inequality a.key op b.key; op is one of <, <=, >, >=."""

    op: str = "<"


@dataclass(frozen=True)
class Band:
    """abs(a.key - b.key) <= width."""

    width: float


@dataclass(frozen=True)
class Workload:
    """Arrival rates and window sizes of one join, with node capacities and resource limits."""

    la: float
    lb: float
    win_a: int
    win_b: int
    bucket_size: int = 10
    node_size: int = 100
    mu: float | None = None
    mem: int | None = None
    sigma: float = 0.01
