"""SQL functions of the model, for users of spark.sql; plain expressions, so Catalyst folds them."""

from __future__ import annotations

from pyspark.sql import SparkSession

_T = "((alpha + 2) * ln(m) + 2)"
# name -> (arguments, body)
FUNCTIONS = {
    "fewpass_capacity": (
        "plan string, m double, alpha double",
        f"case plan when 'mesh_sort' then pow(m, 1.5) when 'weave_sort_3p' then pow(m, 1.5) when 'lean_sort_2p' then m * sqrt(m / {_T}) "
        f"when 'lean_sort_3p' then pow(m, 1.75) / pow({_T}, 0.75) when 'weave_sort_7p' then m * m when 'lean_sort_6p' then m * m / sqrt({_T}) "
        "when 'mesh_square' then m * m / 4 when 'column_sort_3p' then m * sqrt(m / 2) when 'column_sort_lean' then m * sqrt(m / (4 * (alpha + 2) * ln(m) + 2)) "
        "when 'subblock_column_sort' then pow(m, 5.0D / 3) / pow(4, 2.0D / 3) end",
    ),
    "fewpass_bound": ("n double, m double, b double", "(ln(n) - ln(b)) / (ln(m) - ln(b))"),
    "fewpass_displacement_bound": ("n double, q double, alpha double", "n / sqrt(q) * sqrt((alpha + 2) * ln(n) + 1) + n / q"),
    "fewpass_expected_passes": (
        "plan string, m double, alpha double",
        "case plan when 'lean_sort_2p' then 2 + 3 * pow(m, -alpha) when 'lean_sort_3p' then 3 + 4 * pow(m, -alpha) when 'mesh_sort_lean' then 2 + 3 * pow(m, -alpha) "
        "when 'lean_sort_6p' then 6 + 7 * pow(m, -alpha) when 'mesh_sort' then 3 when 'weave_sort_3p' then 3 when 'weave_sort_7p' then 7 end",
    ),
}


def register(spark: SparkSession) -> None:
    for name, (args, body) in FUNCTIONS.items():
        spark.sql(f"create or replace temporary function {name}({args}) returns double return {body}")
