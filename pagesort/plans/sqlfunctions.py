"""The measures and schedules as functions of a session's SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from . import cost, networks

PARAMETERS = "n DOUBLE, p DOUBLE, b DOUBLE, k DOUBLE, c DOUBLE, v DOUBLE, cr DOUBLE, cw DOUBLE"
#: Function names and the measures that they stand for.
MEASURES = {f"sort_cost_{m}": e for m, e in cost.TOTAL.items()} | {"merge_cost": cost.MERGE_B, "preprocess_cost_merge": cost.PREPROCESS_MERGE, "preprocess_cost_internal": cost.PREPROCESS_INTERNAL}


@udtf(returnType="stage int, step int, lo int, hi int")
class Comparators:
    """The comparators of a network, by its kind and its number of wires."""

    def eval(self, kind: str, wires: int):
        yield from {"odd_even": networks.odd_even, "bitonic": networks.bitonic, "shuffle": networks.shuffle_exchange}[kind](wires)


def register(spark: SparkSession) -> None:
    """Measures become SQL functions of (n, p, b, k, c, v, cr, cw), schedules the table function ``comparators``."""
    for name, text in MEASURES.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({PARAMETERS}) RETURNS DOUBLE RETURN {text}")
    spark.udtf.register("comparators", Comparators)
