"""The block-transfer model: capacities, expected passes and bounds, as pure functions.

Memory holds M keys, a block B keys, there are D disks; one pass reads and writes all data once.
"""

from __future__ import annotations

import math
from dataclasses import dataclass


@dataclass(frozen=True)
class MemoryModel:
    """M keys in memory, blocks of B (default: the root of M), D disks; C loads of D blocks fill the memory."""

    M: int
    B: int | None = None
    D: int = 1

    def __post_init__(self):
        if self.M < 4 or self.D < 1:
            raise ValueError("memory needs at least 4 keys and one disk")
        if self.B is None:
            object.__setattr__(self, "B", math.isqrt(self.M))
        if not 0 < self.B <= self.M:
            raise ValueError("a block holds between one key and the whole memory")

    @property
    def C(self) -> float:  # noqa: N802
        return self.M / (self.D * self.B)

    @property
    def side(self) -> int:
        return math.isqrt(self.M)

    def square(self) -> int:
        """The root of M, for plans whose arithmetic needs it whole."""
        if self.side**2 != self.M:
            raise ValueError(f"M={self.M} is not a perfect square")
        return self.side


def spread(M: float, alpha: float) -> float:
    """(alpha + 2) ln M + 2, the term that the probabilistic capacities share."""
    return (alpha + 2) * math.log(M) + 2


#: Each plan's capacity in keys, from M, alpha and the constant c of the lean mesh.
CAPACITY = {
    "mesh_sort": lambda M, a, c: M**1.5,
    "mesh_sort_lean": lambda M, a, c: M * math.sqrt(M / (c * a * math.log(M))),
    "weave_sort_3p": lambda M, a, c: M**1.5,
    "lean_sort_2p": lambda M, a, c: M * math.sqrt(M / spread(M, a)),
    "lean_sort_3p": lambda M, a, c: M**1.75 / spread(M, a) ** 0.75,
    "weave_sort_7p": lambda M, a, c: M**2,  # a whole number: beyond 2^53 a double may lie under it
    "lean_sort_6p": lambda M, a, c: M**2 / math.sqrt(spread(M, a)),
    "mesh_square": lambda M, a, c: M**2 / 4,
    "column_sort_first": lambda M, a, c: M**1.5,
    "column_sort_3p": lambda M, a, c: M * math.sqrt(M / 2),
    "column_sort_lean": lambda M, a, c: M * math.sqrt(M / (4 * (a + 2) * math.log(M) + 2)),
    "subblock_column_sort": lambda M, a, c: M ** (5 / 3) / 4 ** (2 / 3),
}

#: Passes when the plan goes as hoped, and passes of what runs after it failed (none for worst-case plans).
PASSES = {
    "mesh_sort": (3, None), "mesh_sort_lean": (2, "mesh_sort"), "weave_sort_3p": (3, None), "lean_sort_2p": (2, "weave_sort_3p"),
    "lean_sort_3p": (3, "weave_sort_7p"), "weave_sort_7p": (7, None), "lean_sort_6p": (6, "weave_sort_7p"),
    "column_sort_3p": (3, None), "column_sort_lean": (2, "column_sort_3p"), "subblock_column_sort": (4, None),
}


def capacity(plan: str, M: int, alpha: float = 1.0, c: float = 4.0, log_base: str = "M") -> float:
    """Keys that a plan covers. log_base='N' solves the shuffling lemma for all n keys in place of M (lean_sort_2p only)."""
    if log_base == "N" and plan == "lean_sort_2p":
        n = CAPACITY[plan](M, alpha, c)
        for _ in range(100):
            n = M**1.5 / math.sqrt((alpha + 2) * math.log(n) + 2)
        return n
    return CAPACITY[plan](M, alpha, c)


def expected_passes(plan: str, M: int, alpha: float, mode: str = "paper") -> float:
    """First-try passes and, with the chance M^-alpha of failing, the backup's. 'paper' charges lean_sort_3p its backup alone."""
    first, backup = PASSES[plan]
    if backup is None:
        return float(first)
    p = float(M) ** -alpha
    after = PASSES[backup][0] + (0 if plan == "lean_sort_3p" and mode == "paper" else first)
    return first * (1 - p) + after * p


def pass_lower_bound(N: float, M: float, B: float, form: str = "limit") -> float:
    """Passes that any sort of N keys needs; 'finite' keeps the lower-order terms, 'limit' lets M grow."""
    if form == "limit":
        return (math.log(N) - math.log(B)) / (math.log(M) - math.log(B))
    return (math.log2(N) - math.log2(math.e) - math.log2(B)) / (math.log2((M - B) / B) + 3)


def optimal_cost(N: float, mem: MemoryModel) -> float:
    """Block batches of an asymptotically optimal sort: N/(DB) times the quotient of the logs."""
    return N / (mem.D * mem.B) * math.log(N / mem.B) / math.log(mem.M / mem.B)


def optimality_gap(plan: str, M: int, alpha: float, form: str = "limit") -> float:
    """Expected passes over the lower bound at the plan's own capacity, with B the root of M."""
    return expected_passes(plan, M, alpha) / pass_lower_bound(CAPACITY[plan](M, alpha, 4.0), M, math.sqrt(M), form)


def string_sort_cost(K: float, N: float, sigma: int, F: int, mem: MemoryModel) -> dict[str, float]:
    """Three bounds for K strings of N characters in all: character-wise, packed by F characters, and string-wise."""
    if F * sigma**F > mem.M or sigma**F > N:
        raise ValueError("packing F characters needs F * sigma^F <= M and sigma^F <= N")
    log = lambda x: math.log(max(x, 1.0)) / math.log(mem.M / mem.B)
    return {
        "characters": N / mem.B * log(N / mem.B),
        "packed": N / (F * mem.B) * log(N / F) + N / mem.B,
        "strings": K / mem.B * log(K / mem.B) + N / mem.B * log(sigma),
    }


def multiway_passes(N: float, mem: MemoryModel) -> int:
    return 1 + max(0, math.ceil(math.log(N / mem.M) / math.log(mem.M / mem.B) - 1e-9))


# the shuffling lemma


def shuffle_bound(n: float, q: float, alpha: float, form: str = "tight") -> float:
    """How far from home a key may stand after sorted parts of q keys are riffled, with probability 1 - n^-alpha."""
    if form == "loose":
        return n / math.sqrt(q) * math.sqrt((alpha + 2) * math.log(n) + 2)
    return n / math.sqrt(q) * math.sqrt((alpha + 2) * math.log(n) + 1) + n / q


def rank_interval(n: int, q: int, r: int, alpha: float) -> tuple[float, float]:
    """Where the rank, in its own part, of the key of rank r lies with probability 1 - n^-(alpha+1)."""
    half = math.sqrt((alpha + 2) * q * math.log(n) + 1)
    return r * q / n - half, r * q / n + half


def rank_pmf(n: int, q: int, r: int) -> list[float]:
    """Chance of each rank 1..q in its part for the key of rank r, if q of n keys form the part."""
    whole = math.comb(n - 1, q - 1)
    return [math.comb(r - 1, k - 1) * math.comb(n - r, q - k) / whole for k in range(1, q + 1)]


def rank_tail(n: int, q: int, r: int, k: int) -> float:
    """Closed upper bound on the chance of rank k."""
    return (r * q / n / k) ** k * math.exp(-(q - k) * (r / n - k / q))


# buckets


def block_need(N: float, C: float, eps: float, alpha: float) -> float:
    """Least block size that keeps all buckets of a load within a factor of 1 +- eps of their mean."""
    return 3 * (alpha + 1) * math.log(N) / (C * eps**2)


def bucket_chance(eps: float, mean: float) -> float:
    """Lower bound on the chance that one bucket stays within a factor of 1 +- eps of its mean."""
    return 1 - 2 * math.exp(-(eps**2) * mean / 3)


def radix_size_bound(N: float, M: float, B: float, eps: float, k: int) -> float:
    """Largest bucket after k rounds, likely."""
    return N * (1 + eps) ** k * (B / M) ** k


def radix_passes(N: float, M: float, B: float, C: float) -> float:
    """Rounds of (1 + 1/C) passes and a last pass over the finished buckets."""
    return (1 + 1 / C) * math.log(N / M) / math.log(M / B) + 1


def mesh_dirty_bound(tiles: int) -> int:
    """Rows that hold both zeros and ones after the column step of a mesh of so many square tiles."""
    return -(-tiles // 2)


def within_tilde(samples: list[float], f: float, c: float, alpha: float) -> float:
    """Share of trials that used no more than c * alpha * f."""
    return sum(x <= c * alpha * f for x in samples) / len(samples)
