"""The analysis' bounds as plain arithmetic. Constants that the theory leaves open are parameters, 1 by default."""

from __future__ import annotations

import math


def log2n(n: int) -> int:
    """Bits of an id; also the default bandwidth of a link and round."""
    return max(1, math.ceil(math.log2(max(2, n))))


def local_floor(n: int, m: int, degree: int, k: int) -> float:
    """What the busiest machine must do at least: read its input and hear from the others."""
    return (m + n) / k + degree + k


def round_floor(n: int, k: int, deliver: str = "any") -> float:
    """Rounds at least; more if each machine must know the tree edges at its own vertices."""
    return n / k if deliver == "incident" else n / k**2


def weight_bound(total: float, k: int, n: int, largest: float, c: float = 1.0) -> float:
    """Node distribution: the weight that a machine holds at most, with high probability."""
    return 12 * total / k + 4 * c * math.log2(max(2, n)) * largest


def vertices_bound(n: int, k: int) -> float:
    return 6 * n / k


def edges_bound(n: int, m: int, degree: int, k: int) -> float:
    return m / k + degree * math.log2(max(2, n))


def link_bound(n: int, m: int, k: int) -> float:
    """Edges between two machines."""
    return m / k**2 + n / k


def old_link_bound(m: int, degree: int, k: int) -> float:
    """The bound that the one above corrects."""
    return m / k**2 + degree / k


def induced_bound(t: float, eta: float) -> float:
    """Edges among t random vertices of a graph with fewer than eta * n**2 edges, for t of 1 / (3 * eta) or more."""
    return 3 * eta * t * t


def conversion_rounds(messages: float, node_rounds: float, n: int, k: int, bandwidth: float) -> float:
    """Rounds on k machines of a node algorithm that sends point to point."""
    return (messages / (k * k * bandwidth) + node_rounds * math.ceil(n / (k * bandwidth))) * math.log2(max(2, n))


def conversion_broadcast_rounds(broadcasts: float, node_rounds: float, n: int, k: int, bandwidth: float) -> float:
    """The same for one that only broadcasts to neighbours."""
    return (broadcasts / k + node_rounds) * math.ceil(math.log2(max(2, n)) / bandwidth)


def method_bounds(method: str, n: int, m: int, degree: int, k: int, diameter: int = 1) -> tuple[float, float]:
    """(rounds, local work) that theory states for a method, polylogarithmic factors left out."""
    light, full = m / k + degree + k, (m + n) / k + degree + k
    table = {
        "flooding": (n / k + diameter, light),
        "filtering": (n / k, m / k + n),
        "simple": (n / k, m / k + n),
        "improved": (n / k, full),
        "sketch": (n / k**2, full),
        "dense": (n / k**2, float(n) ** 2),
    }
    return table[method]


METHODS = ("flooding", "filtering", "simple", "improved", "sketch", "dense")


def relay_rounds(messages: int, k: int) -> int:
    """Two-phase routing: each of a machine's messages goes by way of another machine."""
    return 2 * math.ceil(messages / max(1, k - 1))


def filtering_levels(k: int, fan_in: int = 2) -> int:
    levels = 0
    while k > 1:
        k, levels = math.ceil(k / fan_in), levels + 1
    return levels


def fit_exponent(ks: list[float], times: list[float]) -> float:
    """x of the best fit of time to k ** -x."""
    a, b = [math.log(k) for k in ks], [math.log(t) for t in times]
    ma, mb = sum(a) / len(a), sum(b) / len(b)
    return -sum((x - ma) * (y - mb) for x, y in zip(a, b)) / sum((x - ma) ** 2 for x in a)
