"""Running a plan: one exchange and one sort for each ranking step, and a ledger of what it costs."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fewpass.plans.layout import pad_to
from fewpass.plans.model import MemoryModel
from fewpass.plans.steps import PassPlan, Step


@dataclass(frozen=True)
class Key:
    """One sort key: a column, its direction and where nulls go."""

    name: str
    descending: bool = False
    nulls_first: bool = True

    def order(self) -> Column:
        c = F.col(self.name)
        return (c.desc_nulls_first() if self.nulls_first else c.desc_nulls_last()) if self.descending else (c.asc_nulls_first() if self.nulls_first else c.asc_nulls_last())


def as_keys(keys) -> list[Key]:
    return [k if isinstance(k, Key) else Key(k) for k in ([keys] if isinstance(keys, (str, Key)) else keys)]


@dataclass
class PassLedger:
    """What a plan costs in the model (block batches read and written, passes) and in Spark (exchanges)."""

    mem: MemoryModel
    rows: list[tuple] = field(default_factory=list)

    def add(self, plan: PassPlan, outcome: str = "ran") -> None:
        batches = -(-plan.size // (self.mem.D * self.mem.B))
        for s in plan.steps:
            moved = int(round(s.passes * batches))
            self.rows.append((len(self.rows), plan.name, s.name, plan.size, moved, moved, float(s.passes), s.exchanges, s.largest, outcome))

    def io_ops(self) -> int:
        return sum(r[4] + r[5] for r in self.rows)

    def passes(self) -> float:
        return sum(r[6] for r in self.rows)

    def exchanges(self) -> int:
        return sum(r[7] for r in self.rows)

    def frame(self, spark) -> DataFrame:
        return spark.createDataFrame(self.rows, "step int, plan string, name string, rows long, model_reads long, model_writes long, passes double, exchanges int, largest_group long, outcome string")


@dataclass
class SortResult:
    """df: the input's columns and `pos`, the final place. report: how the run went."""

    df: DataFrame
    ledger: PassLedger
    report: dict


def partitions(df: DataFrame, groups: int) -> int:
    """As many tasks as there are groups, up to the session's shuffle partitions."""
    return max(1, min(groups, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))))


def rank_in(df: DataFrame, group: str, groups: int, order: list[Column], out: str = "k") -> DataFrame:
    """0-based rank inside each group. Group g goes to task g mod P, so tasks are as even as the groups."""
    routed = df.withColumn("__g", F.expr(group).cast("int")).repartitionById(partitions(df, groups), F.col("__g"))
    return routed.withColumn(out, F.row_number().over(Window.partitionBy("__g").orderBy(*order)).cast("long") - 1).drop("__g")


def apply_step(df: DataFrame, step: Step, order: list[Column]) -> DataFrame:
    for name, expr in step.let:
        df = df.withColumn(name, F.expr(expr))
    if step.group is not None:
        df = rank_in(df, step.group, step.groups, order)
    for name, expr in step.place:
        df = df.withColumn(name, F.expr(expr))
    return df


def order_of(keys, tie: list[str], padded: bool) -> list[Column]:
    return ([F.col("is_pad")] if padded else []) + [k.order() for k in as_keys(keys)] + [F.col(t).asc_nulls_first() for t in tie]


def execute(df: DataFrame, plan: PassPlan, keys, tie: list[str]) -> DataFrame:
    """Fold the plan over rows that carry a dense `pos`; returns the input's columns with the final `pos`."""
    columns = df.columns
    padded = plan.size > plan.n
    out = pad_to(df, plan.n, plan.size) if padded else df
    order = order_of(keys, tie, padded)
    for step in plan.steps:
        out = apply_step(out, step, order)
    if padded:
        out = out.where("is_pad = 0")
    return out.select(*columns)


def check_sorted(df: DataFrame, keys, tie: list[str], block: int, every: int = 1) -> DataFrame:
    """(block, violations): borders of blocks at which the rows on both sides are out of order.

    Blocks are the windows of the last clean-up, ordered inside; so only the first and last row of each can break it,
    and those alone are compared. every > 1 looks at one border in so many: it can prove a failure, never a success.
    """
    edge = df.where(f"(pos % {block}L = 0 or pos % {block}L = {block - 1}L) and ((pos + 1) div {block}L) % {every} = 0")
    order = order_of(keys, tie, False)
    named = [F.col(k.name) for k in as_keys(keys)] + [F.col(t) for t in tie]
    pairs = edge.select("pos", *named).withColumn("__pair", F.expr(f"(pos + 1) div {block}L"))
    ranked = pairs.withColumn("__r", F.row_number().over(Window.partitionBy("__pair").orderBy(*order)) - F.row_number().over(Window.partitionBy("__pair").orderBy("pos")))
    return ranked.groupBy(F.col("__pair").alias("block")).agg(F.count_if(F.col("__r") != 0).alias("violations")).where("violations > 0")


def is_sorted(df: DataFrame, keys, tie: list[str], block: int) -> bool:
    return check_sorted(df, keys, tie, block).isEmpty()


def peak_rows(df: DataFrame) -> DataFrame:
    """(tasks, largest, rows): rows of each task of a step's output, for comparison with the memory."""
    own = df.groupBy(F.spark_partition_id().alias("task")).agg(F.count(F.lit(1)).alias("n"))
    return own.agg(F.count(F.lit(1)).alias("tasks"), F.max("n").alias("largest"), F.sum("n").alias("rows"))


def exchanges_of(df: DataFrame) -> int:
    """Exchanges in the physical plan of a DataFrame."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return sum(line.lstrip(" :+-*").startswith("Exchange") for line in text.splitlines())


#: Metrics of physical operators that observe() adds up.
_METRICS = {"shuffleRecordsWritten": "rows_moved", "shuffleBytesWritten": "bytes_moved", "spillSize": "spilled"}


def observe(df: DataFrame) -> dict[str, int]:
    """Run df and read from its own plan what that took: exchanges, rows and bytes written to them, bytes spilled."""
    run = df._jdf.queryExecution()
    run.toRdd().count()
    out = {"exchanges": 0, "rows_moved": 0, "bytes_moved": 0, "spilled": 0}
    seen, todo = set(), [run.executedPlan()]
    while todo:
        node = todo.pop()
        kind = node.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            todo.append(node.executedPlan())
            continue
        if kind.endswith("QueryStageExec"):
            todo.append(node.plan())
            continue
        if kind != "ReusedExchangeExec" and (key := node.id()) not in seen:
            seen.add(key)
            out["exchanges"] += kind == "ShuffleExchangeExec"
            metrics = node.metrics()
            for name, into in _METRICS.items():
                if metrics.contains(name):
                    out[into] += max(0, metrics.apply(name).value())
        children = node.children()
        todo += [children.apply(i) for i in range(children.size())]
    return out


def materialize(df: DataFrame, mode: str = "persist") -> DataFrame:
    """Keep a level's rows: 'lineage' does nothing, 'persist' caches with spill, 'checkpoint' and 'parquet' write to the folder of spark.checkpoint.dir."""
    if mode == "persist":
        return df.persist(StorageLevel.MEMORY_AND_DISK)
    if mode == "checkpoint":
        return df.checkpoint()
    if mode == "parquet":
        from fewpass.sources.sinks import staged

        return staged(df)
    return df


def with_fallback(df: DataFrame, first: PassPlan, backup: PassPlan, keys, tie: list[str], mem: MemoryModel, keep: str = "persist", detect: str = "full") -> SortResult:
    """Run the likely plan, check its order, and run the sure plan on the original input if the check fails.

    detect='sample' looks at one border in sixteen first and gives up there if it can; success needs the full check.
    """
    ledger = PassLedger(mem)
    tried = materialize(execute(df, first, keys, tie), keep)
    broken = 0
    if detect == "sample":
        broken = check_sorted(tried, keys, tie, first.check, 16).agg(F.count(F.lit(1)).alias("blocks")).first()["blocks"]
    broken = broken or check_sorted(tried, keys, tie, first.check).agg(F.count(F.lit(1)).alias("blocks")).first()["blocks"]
    if not broken:
        ledger.add(first)
        return SortResult(tried, ledger, {"plan": first.name, "fell_back": False, "broken_blocks": 0})
    ledger.add(first, "aborted")
    if keep == "persist":
        tried.unpersist()
    ledger.add(backup, "backup")
    return SortResult(execute(df, backup, keys, tie), ledger, {"plan": backup.name, "fell_back": True, "broken_blocks": broken})


def sure(df: DataFrame, plan: PassPlan, keys, tie: list[str], mem: MemoryModel) -> SortResult:
    ledger = PassLedger(mem)
    ledger.add(plan)
    return SortResult(execute(df, plan, keys, tie), ledger, {"plan": plan.name, "fell_back": False, "broken_blocks": 0})
