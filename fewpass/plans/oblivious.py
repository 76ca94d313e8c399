"""Plans of the oblivious sorts: places depend on rank and position alone, so groups are even whatever the keys."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fewpass.plans.layout import even_run, padded_size, shuffle_place, unshuffle
from fewpass.plans.model import MemoryModel, capacity
from fewpass.plans.run import apply_step, order_of
from fewpass.plans.steps import PassPlan, Step, settle_steps

# columns in steps: pos (place), k (rank in the group), o (sub-sort a row belongs to), col, part, run


def _fits(name: str, n: int, most: float) -> None:
    if n > most:
        raise ValueError(f"{name} covers {most:,.0f} keys at this memory, not {n:,}")


def mesh_sort(n: int, mem: MemoryModel, alternate: bool = True) -> PassPlan:
    """Rows of s places; square tiles sorted row by row with alternating direction, then columns, then half tiles.

    alternate=False leaves out the change of direction: twice as many mixed rows may stay, so the settle may fail.
    """
    s, m = mem.square(), mem.M
    size = padded_size(n, m)
    tiles = size // m
    _fits("mesh_sort", tiles, s)
    col = f"case when (pos div {m}L) % 2 = 1 then {s - 1} - k % {s} else k % {s} end" if alternate else f"k % {s}"
    d = max(1, math.ceil(tiles / 2)) * s
    steps = (
        Step("tiles", group=f"pos div {m}L", groups=tiles, place=(("col", col),), passes=1, exchanges=1, largest=m),
        Step("columns", group="col", groups=s, place=(("pos", f"k * {s}L + col"),), passes=1, exchanges=1, largest=tiles * s),
        *settle_steps(d, size),
    )
    return PassPlan("mesh_sort", n, size, steps)


def explain_io(df: DataFrame, n: int, mem: MemoryModel, keys, tie: list[str]) -> DataFrame:
    """(tile, col, rows, blocks): what the tile step of the mesh writes to every column; a full tile writes the root of M rows, one block of that size, to each."""
    first = mesh_sort(n, mem).steps[0]
    out = apply_step(df.withColumn("tile", F.expr(f"pos div {mem.M}L")), first, order_of(keys, tie, False))
    rows = out.groupBy("tile", F.col("col").cast("long").alias("col")).agg(F.count(F.lit(1)).alias("rows"))
    return rows.withColumn("blocks", F.expr(f"(rows + {mem.B - 1}) div {mem.B}"))


def mesh_sort_lean(n: int, mem: MemoryModel, alpha: float = 1.0, c: float = 4.0, strict: bool = False) -> PassPlan:
    """The columns of a randomly placed input, then blocks of M; right on most inputs."""
    s, m = mem.square(), mem.M
    _fits("mesh_sort_lean", n, capacity("mesh_sort_lean", m, alpha, c) if strict else m * s)
    size = padded_size(n, s)
    steps = (Step("columns", let=(("col", f"pos % {s}"),), group="col", groups=s, place=(("pos", f"k * {s}L + col"),), passes=1, exchanges=1, largest=size // s), *settle_steps(m, size))
    return PassPlan("mesh_sort_lean", n, size, steps, check=m)


def _weave_tail(l: int, s: int, size: int, outer: str | None = None, outers: int = 1, outer_size: int | None = None, first: float = 1.0) -> tuple[Step, ...]:  # noqa: E741
    """Merge the s parts of l sorted runs, riffle them, and clean up l * s places."""
    group = f"{outer} * {s} + part" if outer else "part"
    merge = Step("merge_parts", group=group, groups=outers * s, place=(("pos", shuffle_place("k", "part", s)),), passes=first, exchanges=1, largest=(outer_size or size) // s)
    return (merge, *settle_steps(l * s, size, outer, outers, outer_size))


def weave_sort_3p(n: int, mem: MemoryModel) -> PassPlan:
    """Runs of M dealt over s parts as they are written, s merges of at most M rows, riffle and settle."""
    s, m = mem.square(), mem.M
    size = padded_size(n, m)
    _fits("weave_sort_3p", size // m, s)
    part, _ = unshuffle("k", s)
    runs = Step("form_runs", group=f"pos div {m}L", groups=size // m, place=(("part", part),), passes=1, exchanges=1, largest=m)
    return PassPlan("weave_sort_3p", n, size, (runs, *_weave_tail(size // m, s, size)))


def weave_merge_plan(n: int, l: int, m: int) -> PassPlan:  # noqa: E741
    """Merge l equal runs that are sorted already: pos is run * q + rank. One level of the merge."""
    size = padded_size(n, l * m)
    q = size // l
    steps = (Step("unshuffle", let=(("part", f"(pos % {q}L) % {m}"),), group="part", groups=m, place=(("pos", shuffle_place("k", "part", m)),), passes=1, exchanges=1, largest=size // m), *settle_steps(l * m, size))
    return PassPlan("weave_merge", n, size, steps)


def weave_sort(n: int, l: int, m: int, base: int, name: str = "weave_sort") -> PassPlan:  # noqa: E741
    """The recursive sort, unrolled: split in l, sort each, merge them through m parts; up to `base` rows are sorted at once."""
    levels, cell = 0, base
    while cell < n:
        cell, levels = cell * l, levels + 1
    unit = l**levels * m**levels
    size = padded_size(n, unit)
    steps: list[Step] = []

    def settle(d: int, outers: int, length: int) -> None:
        steps.extend(settle_steps(d, length * outers, "o", outers, length, name=f"settle_{len(steps)}"))

    def merge(outers: int, length: int) -> None:
        """Merge l sorted runs of length/l rows in each of `outers` sub-sorts; pos counts inside a run."""
        if length <= base or length // l < m:
            steps.append(Step(f"merge_{len(steps)}", group="o", groups=outers, place=(("pos", "k"),), passes=1, exchanges=1, largest=length))
            return
        steps.append(Step(f"unshuffle_{len(steps)}", let=(("o", f"o * {m} + cast(pos % {m} as int)"), ("pos", f"pos div {m}L"))))
        merge(outers * m, length // m)
        steps.append(Step(f"riffle_{len(steps)}", let=(("pos", f"pos * {m}L + o % {m}"), ("o", f"o div {m}"))))
        settle(l * m, outers, length)

    def sort(outers: int, length: int) -> None:
        if length <= base or length % l:
            steps.append(Step(f"sort_{len(steps)}", group="o", groups=outers, place=(("pos", "k"),), passes=1, exchanges=1, largest=length))
            return
        q = length // l
        steps.append(Step(f"split_{len(steps)}", let=(("o", f"o * {l} + cast(pos div {q}L as int)"), ("pos", f"pos % {q}L"))))
        sort(outers * l, q)
        steps.append(Step(f"join_{len(steps)}", let=(("o", f"cast(o div {l} as int)"),)))
        merge(outers, length)

    steps.append(Step("start", let=(("o", "0"),)))
    sort(1, size)
    return PassPlan(name, n, size, tuple(steps))


def odd_even_merge_sort(n: int, base: int = 1) -> PassPlan:
    """The two-way special case."""
    return weave_sort(n, 2, 2, base, "odd_even_merge_sort")


def square_way_merge_sort(n: int, s: int, base: int) -> PassPlan:
    """Merge s*s runs through s parts; the parameters are our choice."""
    return weave_sort(n, s * s, s, base, "square_way_merge_sort")


def lean_sort_2p(n: int, mem: MemoryModel, alpha: float = 1.0, strict: bool = False) -> PassPlan:
    """Even runs, riffle, settle blocks of M: two passes that suffice for most random inputs.

    strict holds n to the capacity with the stated chance; else any n is taken and the check decides.
    """
    m = mem.M
    if strict:
        _fits("lean_sort_2p", n, capacity("lean_sort_2p", m, alpha))
    runs = max(1, -(-n // m))
    form = Step("form_runs", let=(("run", even_run("pos", f"{n}L", runs)),), group="run", groups=runs, place=(("pos", shuffle_place("k", "run", runs)),), passes=1, exchanges=1, largest=-(-n // runs))
    return PassPlan("lean_sort_2p", n, n, (form, *settle_steps(m, n)), check=m)


def _lean_inside(n: int, outers: int, m: int) -> tuple[Step, ...]:
    """lean_sort_2p inside each of `outers` even outer runs; pos and o are set, pos counts inside o."""
    longest = -(-n // outers)
    inner = max(1, -(-longest // m))
    length = f"(case when o < {n % outers} then {n // outers + 1}L else {n // outers}L end)"
    form = Step("form_runs", let=(("run", even_run("pos", length, inner)),), group=f"o * {inner} + run", groups=outers * inner, place=(("pos", shuffle_place("k", "run", inner)),), passes=1, exchanges=1, largest=-(-longest // inner))
    return (form, *settle_steps(m, longest * outers, "o", outers, longest, name="inner_settle"))


def _outer_split(n: int, outers: int) -> Step:
    q, r = n // outers, n % outers
    first = f"(case when o <= {r} then o * {q + 1}L else {r * (q + 1)}L + (o - {r}) * {q}L end)"
    return Step("outer_runs", let=(("o", f"cast({even_run('pos', f'{n}L', outers)} as int)"), ("pos", f"pos - {first}")))


def lean_sort_3p(n: int, mem: MemoryModel, alpha: float = 1.0, outers: int | None = None) -> PassPlan:
    """A few big runs, each by the two-pass plan, all in the same steps; riffle, settle."""
    m = mem.M
    outers = outers or max(1, math.ceil(n / capacity("lean_sort_2p", m, alpha)))
    riffle = Step("outer_riffle", let=(("pos", shuffle_place("pos", "o", outers)),))
    return PassPlan("lean_sort_3p", n, n, (_outer_split(n, outers), *_lean_inside(n, outers, m), riffle, *settle_steps(m, n, name="outer_settle")), check=m)


def _second_level(l2: int, s: int, length: int, size: int, block_bound: bool) -> tuple[Step, ...]:
    """Merge l2 sorted sequences of `length` rows through s parts, each part being merged by the same trick.

    block_bound re-forms runs inside the parts as a machine that writes whole blocks must; the short form deals the
    inner parts with the outer ones.
    """
    part_size = l2 * (length // s)
    parts = (Step("outer_unshuffle", let=(("part", f"cast(pos % {s} as int)"), ("pos", f"pos div {s}L"))),)
    if block_bound:
        parts += (Step("part_runs", group=f"part * {l2} + o", groups=s * l2, place=(("pos", "k"),), passes=1, exchanges=1, largest=length // s),)
    merge = Step("inner_merge", let=(("run", f"cast(pos % {s} as int)"),), group=f"part * {s} + run", groups=s * s, place=(("pos", shuffle_place("k", "run", s)),), passes=1 if block_bound else 2, exchanges=1, largest=part_size // s)
    settle = settle_steps(l2 * s, size, "part", s, part_size, name="inner_settle_2")
    riffle = Step("outer_riffle", let=(("pos", f"pos * {s}L + part"),))
    return (*parts, merge, *settle, riffle, *settle_steps(l2 * s, size, name="outer_settle"))


def weave_sort_7p(n: int, mem: MemoryModel, block_bound: bool = False) -> PassPlan:
    """Runs of M*s by the three-pass plan, and a weave of those runs whose merges are weaves again: M^2 keys, always right."""
    s, m = mem.square(), mem.M
    length = m * s
    size = padded_size(n, length)
    l2 = size // length
    _fits("weave_sort_7p", l2, s)
    split = Step("outer_runs", let=(("o", f"cast(pos div {length}L as int)"), ("pos", f"pos % {length}L")))
    runs = Step("form_runs", let=(("run", f"cast(pos div {m}L as int)"),), group=f"o * {s} + run", groups=l2 * s, place=(("part", f"cast(k % {s} as int)"),), passes=1, exchanges=1, largest=m)
    first = _weave_tail(s, s, size, "o", l2, length)
    return PassPlan("weave_sort_7p", n, size, (split, runs, *first, *_second_level(l2, s, length, size, block_bound)))


def lean_sort_6p(n: int, mem: MemoryModel, alpha: float = 1.0) -> PassPlan:
    """The seven-pass plan with two-pass run formation: six passes on most inputs."""
    s, m = mem.square(), mem.M
    l2 = max(1, math.ceil(n / capacity("lean_sort_2p", m, alpha)))
    _fits("lean_sort_6p", l2, s)
    length = padded_size(-(-n // l2), s)
    size = l2 * length
    split = Step("outer_runs", let=(("o", f"cast(pos div {length}L as int)"), ("pos", f"pos % {length}L")))
    steps = (split, *_lean_inside(size, l2, m), *_second_level(l2, s, length, size, False))
    return PassPlan("lean_sort_6p", n, size, steps, check=l2 * s)
