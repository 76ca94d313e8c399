"""The choice of a plan: the fewest passes whose capacity covers the rows."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from fewpass.plans import oblivious
from fewpass.plans.baselines import global_rank
from fewpass.plans.model import MemoryModel, capacity, expected_passes
from fewpass.plans.run import PassLedger, SortResult, as_keys, sure, with_fallback

#: Plans by kind, cheapest first.
ORDER = {"random": ("lean_sort_2p", "weave_sort_3p", "lean_sort_3p", "lean_sort_6p", "weave_sort_7p"), "any": ("weave_sort_3p", "weave_sort_7p")}
BACKUP = {"lean_sort_2p": "weave_sort_3p", "lean_sort_3p": "weave_sort_7p", "lean_sort_6p": "weave_sort_7p", "mesh_sort_lean": "mesh_sort"}


@dataclass(frozen=True)
class Choice:
    plan: str
    backup: str | None
    passes: float
    covers: float

    def __str__(self) -> str:
        return f"{self.plan}: {self.passes:.6g} expected passes, covers {self.covers:,.0f} keys" + (f", backup {self.backup}" if self.backup else "")


def plan_sort(n: int, mem: MemoryModel, alpha: float = 1.0, kind: str = "random") -> Choice:
    """kind='random' trusts the input's order to be random (or randomised before); 'any' takes no chance."""
    if n <= mem.M:
        return Choice("one_load", None, 1.0, mem.M)
    for name in ORDER[kind]:
        if n <= (covers := capacity(name, mem.M, alpha)):
            return Choice(name, BACKUP.get(name), expected_passes(name, mem.M, alpha), covers)
    raise ValueError(f"{n:,} keys are beyond M^2 = {mem.M**2:,}; use native_sort or a larger memory")


def build(name: str, n: int, mem: MemoryModel, alpha: float = 1.0):
    if name in ("lean_sort_2p", "lean_sort_3p", "lean_sort_6p"):
        return getattr(oblivious, name)(n, mem, alpha)
    return getattr(oblivious, name)(n, mem)


def few_pass_sort(df: DataFrame, keys, tie: list[str], mem: MemoryModel, plan: str = "auto", n: int | None = None, alpha: float = 1.0, kind: str = "random", keep: str = "persist") -> SortResult:
    """Sort rows that carry a dense `pos`; the result has the final place in `pos`. `tie` makes rows unique ('pos' alone keeps equal keys in input order).

    'auto' takes the plan of plan_sort; beyond M^2 keys, which no few-pass plan covers, it sorts by ranges (native_sort).
    """
    n = df.count() if n is None else n
    keys = as_keys(keys)
    for k in keys:
        if df.schema[k.name].dataType.typeName() in ("map", "variant"):
            raise TypeError(f"{k.name} is a {df.schema[k.name].dataType.typeName()}, which has no order; project a key from it")
    if plan == "auto":
        plan = plan_sort(n, mem, alpha, kind).plan if n <= mem.M**2 else "native_sort"
    if plan == "one_load" or n <= mem.M and plan != "native_sort":
        from fewpass.plans.steps import PassPlan, Step

        return sure(df, PassPlan("one_load", n, n, (Step("sort", group="0", place=(("pos", "k"),), passes=1, exchanges=1, largest=n),)), keys, tie, mem)
    if plan == "native_sort":
        return SortResult(global_rank(df.drop("pos"), keys, tie, keep=keep), PassLedger(mem), {"plan": plan, "fell_back": False, "broken_blocks": 0})
    first = build(plan, n, mem, alpha)
    if first.check and plan in BACKUP:
        return with_fallback(df, first, build(BACKUP[plan], n, mem, alpha), keys, tie, mem, keep)
    return sure(df, first, keys, tie, mem)
