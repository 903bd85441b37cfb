"""Splitting scarce service rate (CPU) and memory between two windows so that result tuples are most.

Output a unit of time is sigma * (la' * B + lb' * A): probing rates actually served times the windows
they probe. Each strategy returns what it grants to A and to B.
"""

from __future__ import annotations

CPU_STRATEGIES = ("MaxA", "MaxB", "rates", "windows", "equal")
MEM_STRATEGIES = ("MaxA", "MaxB", "rates", "inverse", "equal")
JOINT_STRATEGIES = ("MaxA/Maxlb", "MaxB/Maxla", "MaxA/Maxla", "MaxB/Maxlb", "equal")


def classify(la: float, lb: float, win_a: float, win_b: float, mu: float | None, mem: float | None) -> str:
    """Which resource falls short: none, cpu, memory or both."""
    cpu = mu is not None and la + lb > mu
    memory = mem is not None and win_a + win_b > mem
    return {(False, False): "none", (True, False): "cpu", (False, True): "memory", (True, True): "both"}[cpu, memory]


def _share(total: float, share_a: float, cap_a: float, cap_b: float) -> tuple[float, float]:
    """total by share, capped; what one side can't use goes to the other."""
    a, b = min(total * share_a, cap_a), min(total * (1 - share_a), cap_b)
    spare = total - a - b
    a2 = min(cap_a, a + spare)
    return a2, min(cap_b, b + spare - (a2 - a))


def cpu_split(strategy: str, la: float, lb: float, win_a: float, win_b: float, mu: float) -> tuple[float, float]:
    share = {"MaxA": 1.0, "MaxB": 0.0, "rates": la / (la + lb), "windows": win_a / (win_a + win_b), "equal": 0.5}[strategy]
    return _share(mu, share, la, lb)


def cpu_optimal(la: float, lb: float, win_a: float, win_b: float, mu: float, floor_a: float = 0.0, floor_b: float = 0.0) -> tuple[float, float]:
    """Serve first the stream that probes the larger window, after both floors are met."""
    if floor_a + floor_b > mu:
        raise ValueError("floors exceed the service rate")
    a, b = min(floor_a, la), min(floor_b, lb)
    rest = mu - a - b
    if win_b >= win_a:
        more = min(rest, la - a)
        return a + more, min(lb, b + rest - more)
    more = min(rest, lb - b)
    return min(la, a + rest - more), b + more


def mem_split(strategy: str, la: float, lb: float, mem: float, cap_a: float | None = None, cap_b: float | None = None) -> tuple[float, float]:
    share = {"MaxA": 1.0, "MaxB": 0.0, "rates": la / (la + lb), "inverse": lb / (la + lb), "equal": 0.5}[strategy]
    return _share(mem, share, mem if cap_a is None else cap_a, mem if cap_b is None else cap_b)


def mem_optimal(la: float, lb: float, mem: float, cap_a: float | None = None, cap_b: float | None = None) -> tuple[float, float]:
    """Memory goes to the slower stream's window: the faster one probes it."""
    return mem_split("MaxA" if la <= lb else "MaxB", la, lb, mem, cap_a, cap_b)


def joint_split(strategy: str, la: float, lb: float, mu: float, mem: float) -> tuple[float, float, float, float]:
    """Served rates of A and B, then memory of window A and window B."""
    if strategy == "equal":
        return (*_share(mu, 0.5, la, lb), mem / 2, mem / 2)
    window, rate = strategy.split("/")
    a, b = _share(mu, 1.0 if rate == "Maxla" else 0.0, la, lb)
    return a, b, mem if window == "MaxA" else 0.0, mem if window == "MaxB" else 0.0


def joint_optimal(la: float, lb: float, mu: float, mem: float, cap_a: float | None = None, cap_b: float | None = None) -> tuple[float, float, float, float]:
    """Output is bilinear in (service share, memory share), so a corner of both ranges is best."""
    corners = []
    for first in (1.0, 0.0):
        for window in ("MaxA", "MaxB"):
            a, b = _share(mu, first, la, lb)
            wa, wb = mem_split(window, la, lb, mem, cap_a, cap_b)
            corners.append((a * wb + b * wa, a, b, wa, wb))
    return max(corners, key=lambda c: c[0])[1:]


def joint_output(x: float, win_a: float, mu: float, mem: float, sigma: float) -> float:
    """Output when A is served the share x of mu and window A holds win_a of mem."""
    return sigma * mu * (x * (mem - win_a) + (1 - x) * win_a)
