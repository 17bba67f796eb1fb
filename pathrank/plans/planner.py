"""Sampling plan: path length, number of paths, error bound, and the engine for a graph."""

from __future__ import annotations

import math
from dataclasses import dataclass

#: CSR bytes up to which a graph is sent whole to every executor.
BROADCAST_BYTES = 512 << 20
#: Hubs up to which their degrees are sent to every executor; beyond, they travel with the lists.
BROADCAST_HUBS = 2_000_000


def checked_alpha(alpha: float) -> float:
    if not -0.5 <= alpha <= 0.5:
        raise ValueError("alpha lies in [-1/2, 1/2]")
    return alpha


def samples(n: int, kappa: int, alpha: float = 0.2) -> int:
    """Paths to draw: floor(2 kappa^2 n^(1 - 2 alpha) ln n)."""
    checked_alpha(alpha)
    if n < 1 or kappa < 1:
        raise ValueError("n and kappa start at 1")
    return math.floor(2 * kappa**2 * n ** (1 - 2 * alpha) * math.log(n))


def kappa(n: int, m: int, edge_count: str = "undirected") -> int:
    """Longest path length: floor(ln(n + m)), an undirected edge counted once or ('directed') twice."""
    if edge_count not in ("undirected", "directed"):
        raise ValueError("edge_count is 'undirected' or 'directed'")
    return max(1, math.floor(math.log(n + m * (2 if edge_count == "directed" else 1))))


def error_bound(n: int, alpha: float = 0.2) -> tuple[float, float]:
    """(additive error, probability that it holds): n^(1/2 + alpha), 1 - 1/n^2."""
    checked_alpha(alpha)
    return n ** (0.5 + alpha), 1 - 1 / n**2


def always_rejects(hub_degree: float, max_draws: float, kappa: int) -> bool:
    """Whether plain vertices of `hub_degree` and more would draw by rejection on every path of up to kappa vertices."""
    return max_draws > 1 and hub_degree > max_draws * (kappa - 1) / (max_draws - 1)


@dataclass(frozen=True)
class Policy:
    """How the next unvisited neighbour is drawn.

    max_draws: rejection while the worst-case expected draws stay below it (inclusive: at
    most it); 1 means set difference at every plain vertex. tight: the current vertex isn't
    counted among the neighbours that may be visited. simple: False lets walks come back.
    """

    max_draws: float = 2.0
    inclusive: bool = False
    tight: bool = False
    simple: bool = True
    batch: int = 3

    def __post_init__(self):
        if self.max_draws < 1:
            raise ValueError("max_draws starts at 1")
        if self.batch < 1:
            raise ValueError("a batch has a draw at least")


def engine(n: int, m: int, largest_degree: int, limit: int = BROADCAST_BYTES, slot_cap: int = 65_536) -> str:
    """The engine for a graph: in memory everywhere if it fits, whole lists if all are short, split hubs otherwise."""
    if 8 * (n + 1) + 16 * m <= limit:
        return "broadcast"
    return "placed_reject" if largest_degree <= slot_cap else "split_hub"
