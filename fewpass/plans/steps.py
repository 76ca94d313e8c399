"""The plan language: a sort is a list of steps, and a step ranks rows inside groups and moves them by arithmetic.

A step's group and places are SQL expressions over `pos`, `k` (the 0-based rank in the group) and columns that
earlier steps left; nothing depends on a key's value, so a plan is fixed once the number of rows is known.
"""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class Step:
    """let: columns computed before; group: rows ranked together (None: no ranking); place: columns computed after, from k."""

    name: str
    let: tuple[tuple[str, str], ...] = ()
    group: str | None = None
    groups: int = 1
    place: tuple[tuple[str, str], ...] = ()
    passes: float = 0.0
    exchanges: int = 0
    largest: int = 0


@dataclass(frozen=True)
class PassPlan:
    """Steps for `size` padded rows of which `n` are real; `check` is the block length of the order check, 0 for sure plans."""

    name: str
    n: int
    size: int
    steps: tuple[Step, ...]
    check: int = 0
    scratch: tuple[str, ...] = field(default=("k", "o", "col", "part", "run"))

    @property
    def passes(self) -> float:
        return sum(s.passes for s in self.steps)

    @property
    def exchanges(self) -> int:
        return sum(s.exchanges for s in self.steps)

    def explain(self) -> str:
        rows = [f"{self.name}: n={self.n}, padded to {self.size}, {self.passes:g} passes, {self.exchanges} exchanges"]
        for s in self.steps:
            lets = ", ".join(f"{a} := {b}" for a, b in s.let)
            places = ", ".join(f"{a} := {b}" for a, b in s.place)
            rows.append(f"  {s.name}: {lets + '; ' if lets else ''}" + (f"rank by {s.group} ({s.groups} groups)" if s.group else "no ranking") + (f"; {places}" if places else ""))
        return "\n".join(rows)


def settle_steps(d: int, size: int, outer: str | None = None, outers: int = 1, outer_size: int | None = None, passes: float = 1.0, name: str = "settle") -> tuple[Step, ...]:
    """Clean up a sequence whose rows stand at most d places from home: windows of 2d, then the same shifted by d."""
    length = outer_size or size
    if length <= 2 * d:  # one window holds everything
        group = outer or "0"
        return (Step(name, group=group, groups=outers, place=(("pos", "k"),), passes=passes, exchanges=1, largest=length),)
    out = []
    for i, off in enumerate((0, d)):
        windows = (length + off) // (2 * d) + 1
        w = f"((pos + {off}L) div {2 * d}L)"
        group = f"{outer} * {windows} + {w}" if outer else w
        out.append(Step(f"{name}_{i + 1}", group=group, groups=outers * windows, place=(("pos", f"k + greatest(0L, {w} * {2 * d}L - {off}L)"),), passes=passes if i else 0.0, exchanges=1, largest=2 * d))
    return tuple(out)
