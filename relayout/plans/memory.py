"""Memory a worker, and the number of replicas of the adjacency that fits."""

from __future__ import annotations

#: Bytes of a stored non-zero and of an activation.
NONZERO, ACTIVATION = 12, 4


def worker_bytes(vertices: int, nonzeros: int, widths: tuple[int, ...], workers: int, replicas: int) -> float:
    return (NONZERO * nonzeros * replicas + ACTIVATION * vertices * sum(widths)) / workers


def max_replicas(vertices: int, nonzeros: int, widths: tuple[int, ...], workers: int, worker_memory: float) -> int:
    """The most replicas, a divisor of the workers, that leave room for a worker's share of the activations; at least one."""
    room = worker_memory - ACTIVATION * vertices * sum(widths) / workers
    fit = room * workers / (NONZERO * nonzeros) if nonzeros else workers
    return max([r for r in range(1, workers + 1) if workers % r == 0 and r <= fit], default=1)


def cheapest_replicas(vertices: int, nonzeros: int, width: int, workers: int) -> int:
    """On shared storage a replica is a second reading of the panel files: replicas that make read plus moved bytes least."""
    cost = lambda r: r * NONZERO * nonzeros + ((workers / r - 1) + (r - 1) / r) * vertices * width * 8
    return min((r for r in range(1, workers + 1) if workers % r == 0), key=lambda r: (cost(r), r))
