"""Table functions: plans and circuits as rows, and the rolling clean-up over an ordered table argument."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="step int, name string, rank_by string, place_rule string, passes double, exchanges int")
class PlanSteps:
    """plan_steps(plan, M, n): the steps a plan would run."""

    def eval(self, plan: str, memory: int, n: int):
        from fewpass.plans.model import MemoryModel
        from fewpass.plans.planner import build

        for i, s in enumerate(build(plan, n, MemoryModel(memory)).steps):
            yield i, s.name, s.group, "; ".join(f"{a} := {b}" for a, b in (*s.let, *s.place)), float(s.passes), s.exchanges


@udtf(returnType="step int, lo int, hi int")
class Comparators:
    """comparators(name, n): a circuit's comparators in order."""

    def eval(self, name: str, n: int):
        from fewpass.plans.principle import circuit

        for i, (lo, hi) in enumerate(circuit(name, n)):
            yield i, lo, hi


@udtf(returnType="g long, pos long, key double, id long")
class RollingSettle:
    """rolling_settle(TABLE(g, pos, key, id) PARTITION BY g ORDER BY pos, h): ships the lowest row whenever more than h are held."""

    def __init__(self):
        self.held: list = []
        self.at = 0
        self.g = None

    def eval(self, row, h: int):
        import heapq

        self.g = row["g"]
        heapq.heappush(self.held, (row["key"], row["id"]))
        if len(self.held) > h:
            yield self._ship()

    def terminate(self):
        while self.held:
            yield self._ship()

    def _ship(self):
        import heapq

        key, one = heapq.heappop(self.held)
        self.at += 1
        return self.g, self.at - 1, key, one


def register(spark: SparkSession) -> None:
    spark.udtf.register("plan_steps", PlanSteps)
    spark.udtf.register("comparators", Comparators)
    spark.udtf.register("rolling_settle", RollingSettle)
