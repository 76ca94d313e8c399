"""Plans of the columnsort family, the earlier methods to compare with: columns of r rows, s of them, in column order."""

from __future__ import annotations

import math

from fewpass.plans.layout import padded_size
from fewpass.plans.model import MemoryModel
from fewpass.plans.steps import PassPlan, Step


def _sort(name: str, place: str, r: int, s: int, passes: float, let=()) -> Step:
    """Sort every column; `place` maps the rank k and the column to the next place p in column order."""
    return Step(name, let=(*let, ("col", f"cast(pos div {r}L as int)")), group="col", groups=s, place=(("pos", place),), passes=passes, exchanges=1, largest=r)


def _finish(r: int, s: int) -> tuple[Step, ...]:
    """Sort columns, then windows shifted by half a column; the first and the last half window hold r/2 rows each."""
    shifted = f"((pos + {r // 2}L) div {r}L)"
    return (
        _sort("sort_columns_5", f"col * {r}L + k", r, s, 0),
        Step("sort_shifted_7", group=shifted, groups=s + 1, place=(("pos", f"k + greatest(0L, {shifted} * {r}L - {r // 2}L)"),), passes=1, exchanges=1, largest=r),
    )


def _check(n: int, r: int, s: int, least: float, strict: bool) -> None:
    if r % 2 or r % s:
        raise ValueError(f"the column length r={r} must be even and a multiple of s={s}")
    if n > r * s:
        raise ValueError(f"{r} x {s} places do not hold {n} rows")
    if strict and r < least:
        raise ValueError(f"r={r} is under {least:g}, so not every input is sorted")


def column_sort(n: int, r: int, s: int, strict: bool = True, name: str = "column_sort") -> PassPlan:
    """Eight steps: columns are sorted, dealt over all columns, sorted, dealt back, sorted, and settled half a column apart."""
    _check(n, r, s, 2 * (s - 1) ** 2, strict)
    dealt = f"(k * {s}L + col)"
    steps = (
        _sort("sort_columns_1", f"(pos_next % {s}) * {r}L + pos_next div {s}L".replace("pos_next", f"(col * {r}L + k)"), r, s, 1),
        _sort("sort_columns_3", dealt, r, s, 1),
        *_finish(r, s),
    )
    return PassPlan(name, n, r * s, steps)


def column_sort_3p(n: int, mem: MemoryModel, strict: bool = True) -> PassPlan:
    """The external form: a column is a memory load."""
    r = mem.M
    s = max(1, math.ceil(n / r))
    while r % s:
        s += 1
    return column_sort(n, r, s, strict, "column_sort_3p")


def column_sort_lean(n: int, r: int, s: int) -> PassPlan:
    """Without the first two steps; only inputs that the shuffle leaves within half a column of home come out sorted."""
    _check(n, r, s, 0, False)
    steps = (_sort("sort_columns_3", f"k * {s}L + col", r, s, 1), *_finish(r, s))
    return PassPlan("column_sort_lean", n, r * s, steps, check=r // 2)


def subblock_column_sort(n: int, r: int, s: int, strict: bool = True, skip_first: bool = False, block_step: bool = True) -> PassPlan:
    """Columnsort with a step that spreads every square block of side sqrt(s) over all columns.

    skip_first drops the first two steps and block_step the extra one, to see what either contributes.
    """
    u = math.isqrt(s)
    if u * u != s or r % u:
        raise ValueError(f"s={s} must be a perfect square whose root divides r={r}")
    _check(n, r, s, 4 * s**1.5, strict)
    steps: list[Step] = []
    if not skip_first:
        steps.append(_sort("sort_columns_1", f"((col * {r}L + k) % {s}) * {r}L + (col * {r}L + k) div {s}L", r, s, 1))
    if block_step:
        entry = f"((k % {u}) * {u} + col % {u})"
        row = f"((k div {u}L) * {s // u} + col div {u})"
        steps.append(_sort("sort_columns_3", f"{entry} * {r}L + {row}", r, s, 1))
        steps.append(_sort("sort_spread", f"k * {s}L + col", r, s, 1))
    else:
        steps.append(_sort("sort_columns_3", f"k * {s}L + col", r, s, 1))
    steps += _finish(r, s)
    return PassPlan("subblock_column_sort", n, r * s, tuple(steps), check=r // 2 if skip_first else 0)


def snake_sort(n: int, side: int, rounds: int) -> PassPlan:
    """The mesh ancestor: rows in alternating direction and columns by turns, then rows once more; the snake is the order."""
    size = padded_size(n, side)
    cols = side
    rows = size // side
    steps: list[Step] = []
    col = f"case when (pos div {cols}L) % 2 = 1 then {cols - 1} - k else k end"
    for i in range(rounds):
        steps.append(Step(f"rows_{i + 1}", let=(("o", f"cast(pos div {cols}L as int)"),), group="o", groups=rows, place=(("col", f"cast({col} as int)"),), passes=1, exchanges=1, largest=cols))
        steps.append(Step(f"columns_{i + 1}", group="col", groups=cols, place=(("pos", f"k * {cols}L + col"),), passes=1, exchanges=1, largest=rows))
    steps.append(Step("rows_last", let=(("o", f"cast(pos div {cols}L as int)"),), group="o", groups=rows, place=(("pos", f"o * {cols}L + k"),), passes=1, exchanges=1, largest=cols))
    return PassPlan("snake_sort", n, size, tuple(steps))


def snake_rounds(side: int) -> int:
    return math.ceil(math.log2(max(2, side))) + 1
