"""Mixing sources to target weights with a time-varying curriculum.

Every source gets a word budget: a share of the whole by weight, stopped at a number of epochs of the source, the
excess dealt again by weight. Inside a source, documents stand in hash order; whole epochs are taken as they come
and the last, partial one takes documents from the front. Each source also has a schedule, a weight that changes
over training time. The schedule is integrated, and the cumulative demand is inverted: the word at which a copy of
a document starts tells the time at which it is due. Sorting by that time gives the training order.

Places inside a source come from two-level prefix sums over hash buckets, so no task ever holds a whole source.

Defined results: null text has size 0; documents of size 0 take nothing; the null source is a source of its own and
comes last; rows that repeat (id, source, size) are planned alike and each counts; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fewpass.llm.common import small_side

WEIGHTS = (1, 2, 3)
EPOCHS = 3
#: Hash buckets of a source; raise it with the corpus so that a bucket of the largest source stays sortable in a task.
BUCKETS = 4096
#: How much a source's rate falls (or rises) over training: its weight goes from (1 + tilt) to (1 - tilt) of its mean.
TILTS = (0.5, 0.0, -0.5)

WORDS = r"[^\x20\x09-\x0D]+"


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORDS)), F.lit(0)).cast("long")


def due(share: Column, tilt: Column) -> Column:
    """Time at which a source with this tilt has emitted this share: the inverse of t + tilt * t * (1 - t)."""
    root = F.sqrt((1 + tilt) * (1 + tilt) - 4 * tilt * share)
    return F.when(tilt == 0, share).otherwise(((1 + tilt) - root) / (2 * tilt))


def budgets(sized: DataFrame, weights: tuple = WEIGHTS, epochs: int = EPOCHS, tilts: tuple = TILTS) -> DataFrame:
    """One row per source: source, source_size, target, tilt. `sized` has source and size.

    Sources in order of (epochs * size / weight) hit their stop one after the other; the level shared by those that
    do not is the highest of the levels found while the stopped ones are taken out.
    """
    own = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    named = Window.orderBy(F.col("source").asc_nulls_last())
    k = F.row_number().over(named) - 1
    pick = lambda xs: F.element_at(F.array(*[F.lit(x) for x in xs]), (F.pmod(k, F.lit(len(xs))) + 1).cast("int"))
    own = own.withColumn("weight", pick(weights)).withColumn("tilt", pick([float(x) for x in tilts]))
    stops = F.col("source_size") * epochs
    filling = Window.orderBy((stops / F.col("weight")), F.col("source").asc_nulls_last())
    everything = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    after = filling.rowsBetween(0, Window.unboundedFollowing)
    total = F.sum("source_size").over(everything)
    before = F.coalesce(F.sum(stops).over(filling.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    own = own.withColumn("level", (total - before) / F.sum("weight").over(after))
    own = own.withColumn("level", F.max("level").over(everything))
    target = F.least(stops.cast("double"), F.col("weight") * F.col("level"))
    return own.select("source", "source_size", target.alias("target"), "tilt")


def plan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple = WEIGHTS, epochs: int = EPOCHS, tilts: tuple = TILTS, buckets: int = BUCKETS, stage=lambda df: df) -> DataFrame:
    """One row per distinct (id, source, size): also rows, source_size, target, tilt, copies, start, source_taken.

    `start` is the number of the source's words before the document in hash order.
    """
    sized = docs.select(F.col(id_col).alias("id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size"))
    sized = stage(sized.groupBy("id", "source", "size").agg(F.count(F.lit(1)).alias("rows")))
    each = sized.withColumn("mass", F.col("size") * F.col("rows")).withColumn("order", F.md5(F.coalesce(F.col("id").cast("string"), F.lit("")).cast("binary")))
    each = each.withColumn("bucket", F.pmod(F.conv(F.substring("order", 1, 8), 16, 10).cast("long") * buckets / F.lit(1 << 32), F.lit(float(buckets))).cast("int"))
    limits = budgets(sized.select("source", (F.col("size") * F.col("rows")).alias("size")), weights, epochs, tilts)
    sums = each.groupBy("source", "bucket").agg(F.sum("mass").alias("mass"))
    front = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select("source", "bucket", F.coalesce(F.sum("mass").over(front), F.lit(0)).alias("offset"))
    offsets = offsets.alias("o").join(small_side(limits, limits.count()).alias("l"), F.col("o.source").eqNullSafe(F.col("l.source"))).select("o.*", "source_size", "target", "tilt")
    inside = Window.partitionBy("source", "bucket").orderBy("order", "id", "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = each.withColumn("inner", F.coalesce(F.sum("mass").over(inside), F.lit(0)))
    placed = placed.alias("p").join(offsets.alias("o"), F.col("p.source").eqNullSafe(F.col("o.source")) & (F.col("p.bucket") == F.col("o.bucket"))).select("p.id", "p.source", "p.size", "p.rows", "p.mass", (F.col("inner") + F.col("offset")).alias("start"), "source_size", "target", "tilt")
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0)
    rest = F.col("target") - whole * F.col("source_size")
    extra = (F.col("start") + F.col("mass") / 2 <= rest) & (F.col("size") > 0) & (whole < epochs)
    return placed.withColumn("copies", F.when(F.col("size") > 0, whole + extra.cast("long")).otherwise(0).cast("long"))


def per_document(planned: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """One row per document row: id, size, source_size, target, taken, first_due (null if not taken)."""
    each = planned.withColumn("row", F.explode(F.sequence(F.lit(1).cast("long"), "rows")))
    return each.select(
        F.col("id").alias(id_col), "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"),
        F.when(F.col("copies") > 0, F.round(F.abs(due(F.col("start") / F.greatest("target", F.col("source_size") * 1e-9), F.col("tilt"))), 6)).alias("first_due"),
    )


def curriculum(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", **options) -> DataFrame:
    """The mix itself: every copy of every document taken, all columns kept, with `mix_copy` and `mix_due`, range-sorted by time."""
    planned = plan(docs, id_col, text_col, source_col, **options).where("copies > 0")
    planned = planned.select(*[F.col(c).alias(f"__{c}") for c in ("id", "source", "size", "copies", "start", "target", "source_size", "tilt")])  # docs may have such names too
    keyed = docs.select(*[docs[c] for c in docs.columns if c not in ("mix_copy", "mix_due")], word_count(docs[text_col]).alias("__words"))
    match = keyed[id_col].eqNullSafe(planned["__id"]) & keyed[source_col].eqNullSafe(planned["__source"]) & (keyed["__words"] == planned["__size"])
    each = keyed.join(planned.hint("shuffle_hash"), match).withColumn("mix_copy", F.explode(F.sequence(F.lit(0).cast("long"), F.col("__copies") - 1)))
    share = F.least(F.lit(1.0), (F.col("mix_copy") * F.col("__source_size") + F.col("__start")) / F.greatest("__target", F.lit(1.0)))
    each = each.withColumn("mix_due", due(share, F.col("__tilt")))
    return each.drop(*planned.columns, "__words").select(*[c for c in docs.columns if c not in ("mix_copy", "mix_due")], "mix_copy", "mix_due").sort("mix_due", id_col, "mix_copy")


#: The same result in DuckDB, for the default weights and epochs, from a table or view `docs` (doc_id, text, source).
ORACLE = """
with sized as (select doc_id, source, cast(len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) as bigint) as size from {docs}),
own as (select source, sum(size)::bigint as source_size from sized group by source),
ranked as (select *, row_number() over (order by encode(source) nulls last) - 1 as k from own),
weighted as (select source, source_size, k % 3 + 1 as weight, case k % 3 when 0 then 0.5::double when 1 then 0.0::double else -0.5::double end as tilt, (source_size * 3)::bigint as stop from ranked),
levelled as (select *, ((sum(source_size) over ())::bigint - coalesce(sum(stop) over (order by stop::double / weight, encode(source) nulls last rows between unbounded preceding and 1 preceding), 0)::bigint)::double
    / (sum(weight) over (order by stop::double / weight, encode(source) nulls last rows between current row and unbounded following))::bigint as level from weighted),
limits as (select source, source_size, tilt, least(stop::double, weight * max(level) over ()) as target from levelled),
placed as (select d.doc_id, d.size, d.source, l.source_size, l.target, l.tilt,
    coalesce(sum(d.size) over (partition by d.source order by md5(cast(d.doc_id as varchar)), d.doc_id, d.size rows between unbounded preceding and 1 preceding), 0)::bigint as start
    from sized d join limits l on d.source is not distinct from l.source),
counted as (select *, case when size = 0 then 0 else cast(floor(target / source_size) as bigint)
    + case when start + size::double / 2 <= target - floor(target / source_size) * source_size and floor(target / source_size) < 3 then 1 else 0 end end as copies from placed)
"""
ORACLE_PER_DOCUMENT = """
select doc_id, size, source_size, target, cast(size * copies as bigint) as taken,
    case when copies > 0 then round(abs(case when tilt = 0 then start / greatest(target, source_size * 1e-9) else ((1 + tilt) - sqrt((1 + tilt) * (1 + tilt) - 4 * tilt * (start / greatest(target, source_size * 1e-9)))) / (2 * tilt) end), 6) end as first_due
from counted
"""
