"""Circuit cost model: gates, depth, bytes and rounds of each method. Values are of the model, never measurements."""

from __future__ import annotations

import math
from dataclasses import dataclass


@dataclass(frozen=True)
class SecurityParams:
    kappa: int = 128
    sigma: int = 40


@dataclass(frozen=True)
class CircuitCost:
    size: float
    depth: float

    def __add__(self, other: CircuitCost) -> CircuitCost:
        return CircuitCost(self.size + other.size, self.depth + other.depth)

    def times(self, count: float) -> CircuitCost:
        """Side by side: sizes add up, depth stays."""
        return CircuitCost(self.size * count, self.depth)

    def repeated(self, count: float) -> CircuitCost:
        return CircuitCost(self.size * count, self.depth * count)


def _log(n: float) -> int:
    return max(1, math.ceil(math.log2(max(2, n))))


def comparators(n: int) -> int:
    """Of a bitonic network on the next power of two."""
    k = _log(n)
    return (1 << k) * k * (k + 1) // 4


@dataclass(frozen=True)
class Model:
    """``sorter``: bitonic or two_server. ``bit_protocol``: garbled or bitwise. Payload of ``attributes`` 32-bit values."""

    sorter: str = "bitonic"
    bit_protocol: str = "garbled"
    triples_offline: bool = True
    attributes: int = 2
    key_bits: int = 32
    security: SecurityParams = SecurityParams()

    @property
    def payload(self) -> int:
        return 32 * self.attributes

    def sort(self, n: int, key: int | None = None) -> CircuitCost:
        k, wide = _log(n), (key or self.key_bits) + self.payload
        return CircuitCost(comparators(n) * wide, k * (k + 1) / 2) if self.sorter == "bitonic" else CircuitCost(n * k * wide, k)

    def scan(self, n: int, gate: int | None = None) -> CircuitCost:
        k = _log(n)
        return CircuitCost(2 * (1 << k) * (gate or self.key_bits), 2 * k)

    def compaction(self, n: int) -> CircuitCost:
        k = _log(n)
        return CircuitCost(0.5 * (1 << k) * k * self.payload, k) + self.scan(n)

    def expansion(self, m: int) -> CircuitCost:
        return CircuitCost(m * _log(m) * (self.payload + self.key_bits), _log(m)) + self.scan(m).repeated(2)

    def pk_join(self, left: int, right: int) -> CircuitCost:
        both = left + right
        return self.sort(both).repeated(2) + self.scan(both, self.key_bits + self.payload)

    def draw(self) -> CircuitCost:
        return CircuitCost(self.key_bits**2, self.key_bits)

    def jumps(self, n: int, s: int, mode: str = "reduced") -> int:
        from ..sampling.without_replacement import jump_count

        return jump_count(n, s, self.security.sigma, mode)

    def quota(self, s: int) -> CircuitCost:
        return self.sort(s) + self.scan(s).repeated(2)

    def batch(self, method: str, n: int, s: int, mode: str = "reduced") -> CircuitCost:
        """All n/s samples of a method."""
        samples = max(1, n // s)
        if method == "shuffle":
            return self.sort(n, self.security.sigma + 2 * _log(n))
        if method == "with":
            return self.draw().times(n) + self.pk_join(n, n) + self.sort(n)
        solve = self.draw().times(s) + self.sort(s).repeated(2) + self.pk_join(s, s).repeated(self.jumps(n, s, mode))
        if method == "without":
            return solve.times(samples) + self.pk_join(n, n) + self.sort(n)
        if method == "stratified":
            sizes = self.sort(n) + self.scan(n, self.key_bits + self.payload) + self.compaction(n) + self.quota(s)
            return sizes + (self.expansion(s).times(4) + solve).times(samples) + self.pk_join(n, n) + self.sort(n)
        if method == "poisson":
            return (self.draw().times(n) + self.compaction(n)).times(samples)
        if method == "quadratic":
            return CircuitCost(s * s * self.key_bits, s * _log(self.key_bits)).times(samples) + self.pk_join(n, n) + self.sort(n)
        raise ValueError(method)

    def per_sample(self, method: str, n: int, s: int) -> CircuitCost:
        whole = self.batch(method, n, s)
        return CircuitCost(whole.size / max(1, n // s), whole.depth)

    def query(self, rows: int, grouped: bool, aggregates: int = 1, joins: int = 0) -> CircuitCost:
        """An aggregate over ``rows`` rows: the sample's for prepared samples, all for exact engines; ``joins`` made online."""
        cost = CircuitCost(rows * self.key_bits * (2 + aggregates), _log(rows))
        if grouped:
            cost = cost + self.sort(rows) + self.scan(rows, self.payload) + self.compaction(rows)
        for _ in range(joins):
            cost = cost + self.pk_join(rows, rows)
        return cost

    def bytes(self, cost: CircuitCost) -> float:
        if self.bit_protocol == "garbled":
            return cost.size * 2 * self.security.kappa / 8
        return cost.size * (4 / 8 + (0 if self.triples_offline else 2 * self.security.kappa / 8))

    def rounds(self, cost: CircuitCost) -> float:
        return 2 if self.bit_protocol == "garbled" else cost.depth
