"""Sizes and probabilities of the structures; plain numbers, and a few as SQL expressions for grids."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

WORD = 64


def fill_probability(m: float, k: int, n: float) -> float:
    """Chance that a given bit is set after n items."""
    return -math.expm1(k * n * math.log1p(-1 / m))


def fpr(m: float, k: int, n: float) -> float:
    return fill_probability(m, k, n) ** k


def best_k(m: float, n: float) -> float:
    return m / n * math.log(2)


def best_whole_k(m: float, n: float, most: int = 64) -> int:
    return min(range(1, most + 1), key=lambda k: fpr(m, k, n))


def min_bits(n: int, k: int, target: float) -> int:
    """Least m with a false positive rate of at most ``target``."""
    low, high = 1, 2
    while fpr(high, k, n) > target:
        high *= 2
    while low < high:
        mid = (low + high) // 2
        low, high = (low, mid) if mid > 1 and fpr(mid, k, n) <= target else (mid + 1, high)
    return low


def min_k(m: int, n: int, target: float, most: int = 64) -> int | None:
    return next((k for k in range(1, most + 1) if fpr(m, k, n) <= target), None)


def expected_hits(m: float, k: int, n: float) -> float:
    """Common bits of two unrelated filters by the binomial model."""
    return k * n * fill_probability(m, k, n)


def expected_common_bits(m: float, k: int, n: float) -> float:
    """The same counted by bits, right for dense filters too."""
    return m * fill_probability(m, k, n) ** 2


def max_items_unconfusable(m: int, k: int) -> int:
    low, high = 0, m
    while low < high:
        mid = (low + high + 1) // 2
        low, high = (mid, high) if expected_hits(m, k, mid) < k else (low, mid - 1)
    return low


def unconfusable_bits(n: float, k: int) -> int:
    """The least power of two for which ``n`` items stay below the limit; above 2**37 bits indices have 60."""
    m = 64
    while expected_hits(m, k, n) >= k:
        m *= 2
    if m > 1 << 60:
        raise ValueError("no filter of up to 2**60 bits is sparse enough")
    return m


def hash_table_bits(n: float, kind: str = "open", submitters: bool = True) -> float:
    """32-bit values and pointers: open tables half full, chained ones three quarters."""
    return {"open": 32 / 0.5, "chained": 64 / 0.75}[kind] * n + 64 * n * submitters


def rehash_bits(n: float, k: int = 6, bits_per_item: int = 8) -> float:
    return k * math.log2(bits_per_item * n)


def hybrid_bits(sites: int, n_hat: float, bits_per_item: int = 8) -> float:
    return bits_per_item * sites * n_hat


def two_level_bits(sites: int, n_prime: float, bits_per_item: int = 8) -> float:
    return 2 * bits_per_item * sites * n_prime


def aging_bits(sites: int, n_prime: float, bits_per_item: int = 8) -> float:
    return 3 * bits_per_item * sites * n_prime


def expected_tests(p: float, k: int) -> float:
    """Bit tests of a non-member that stops at its first zero bit."""
    return sum(p**j for j in range(k))


def any_false(phi: float, sites: int) -> float:
    """Chance that an item is falsely matched with any of the other sites."""
    return 1 - (1 - phi) ** (sites - 1)


def wire_collision_rate(others: float, bits: int = 32) -> float:
    return others / 2.0**bits


def power_of_two(n: float, rounding: str = "nearest") -> int:
    """The power of two for n: ``nearest`` in distance (ties up), in ``log``, ``up`` or ``down``."""
    low = 1 << max(0, math.floor(math.log2(n)))
    low = low if low <= n else low >> 1
    high = low if low == n else low << 1
    return {"down": low, "up": high, "nearest": low if n - low < high - n else high, "log": low if n * n < low * high else high}[rounding]


@dataclass(frozen=True)
class FilterSpec:
    """All parameters of one set of filters."""

    k: int = 6
    bits_per_item: int = 8
    n_hat: int = 1
    sites: int = 1
    sizing: str = "nested"  # or "plain"
    rounding: str = "log"  # nearest in ratio: linear ``nearest`` takes 24,000 items to 16,384, and its filters overfill
    factor: int = 1  # 2: twice the power of two
    pow2_sites: bool = False
    wire_bits: int = 32
    key: str = "k"

    @property
    def n_prime(self) -> int:
        return max(8, power_of_two(self.n_hat, self.rounding) * self.factor)

    @property
    def site_bits(self) -> int:
        """m: bits of a site's filter."""
        return max(WORD, self.bits_per_item * (self.n_hat if self.sizing == "plain" else self.n_prime))

    @property
    def master_bits(self) -> int:
        """M: a multiple of m, so the master's indices determine the site's."""
        sites = 1 << (self.sites - 1).bit_length() if self.pow2_sites else self.sites
        return self.bits_per_item * sites * self.n_prime

    def plain(self) -> FilterSpec:
        return replace(self, sizing="plain")


#: The same formulas in SQL, over columns m, k, n.
FILL_SQL = "(1 - pow(1 - 1.0 / m, CAST(k AS DOUBLE) * n))"
FPR_SQL = f"pow({FILL_SQL}, k)"
