"""Cost formulas and the theory's calculators; unknown constants are parameters with default 1."""

from __future__ import annotations

import math


def cpu(n_obs: float, rank: int, circuits: float = 1, c: float = 1.0) -> float:
    return c * circuits * rank * n_obs


def rotate(i_rotor: float, rank: int, slots: int, circuits: float = 1, d: float = 1.0) -> float:
    """All rotor rows, each sent over every slot."""
    return d * circuits * rank * slots * i_rotor


def publish(i_max: float, rank: int, d: float = 1.0) -> float:
    return d * rank * i_max


def shuffle_all(sizes: list[int], rank: int) -> float:
    return rank * sum(sizes)


def regime(n_obs: float, i_rotor: float, rank: int, slots: int, c: float = 1.0, d: float = 1.0) -> str:
    return "cpu" if cpu(n_obs, rank, 1, c) > rotate(i_rotor, rank, slots, 1, d) else "network"


def space(sizes: list[int], rotor: int, n_obs: float, rank: int, slots: int) -> tuple[float, float]:
    """Numbers for each machine: with all factors divided, and with replicated mirrors."""
    order, points = len(sizes), n_obs * (len(sizes) - 1) / slots
    anchor = max((n for m, n in enumerate(sizes) if m != rotor))
    mirrors = sum(sizes) - sizes[rotor] - anchor
    return points + sum(sizes) * rank / slots, points + (sizes[rotor] + anchor) * rank / slots + mirrors * rank * (order > 2)


def barriers(method: str, order: int, slots: int, rank: int = 1) -> int:
    return {"ring": order - 1, "rounds": (order - 1) * slots, "gather": (order - 1) * slots, "strata": slots ** (order - 1), "als": order, "column": order * rank, "mapreduce": order * order * rank}[method]


def covering_log(rank: int, size: int, nu: float, eps: float) -> float:
    return (rank**3 + 3 * rank * size) * math.log(12 * nu / eps)


def gap_bound(rank: int, size: int, n: float, gamma: float = 1.0, c: float = 1.0) -> float:
    return c * gamma * ((rank**3 + 3 * rank * size) * math.log(size**1.5) / n) ** 0.25


def rmse_bound(rank: int, size: int, n: float, noise_observed: float, noise: float, gamma: float = 1.0, c: float = 1.0, c2: float = 1.0) -> float:
    return gap_bound(rank, size, n, gamma, c) + noise_observed / (c2 * math.sqrt(n)) + noise / math.sqrt(size**3)


def sample_need(rank: int, size: int, noise_free: bool = False) -> float:
    free = rank**3 + 3 * rank * size
    return free if noise_free else free * math.log(size**1.5)


def unfolding_need(n1: float, n2: float, rank: int, beta: float = 2.01) -> float:
    n = max(n1, n2)
    return n**1.2 * rank * beta * math.log(n)


def storage_ratio(sizes: list[int], rank: int) -> float:
    return rank * sum(sizes) / math.prod(sizes)


def perturbation_gap(norms: list[float], moves: list[float]) -> float:
    """Bound of the distance of two CP tensors whose factors have at most these norms and differ by at most these norms.

    The difference telescopes: in its k-th term factor k is replaced by its move, those before are the old ones, those after the new ones.
    """
    total = 0.0
    for k, move in enumerate(moves):
        total += move * math.prod(norms[:k]) * math.prod(n + d for n, d in zip(norms[k + 1 :], moves[k + 1 :], strict=True))
    return total
