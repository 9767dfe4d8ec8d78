"""As-of joins: for each row on the left the best earlier row on the right, without pairing them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def latest_before(probes: DataFrame, rows: DataFrame, on: list[str], at: str, time: str, value: str) -> DataFrame:
    """Every column of ``probes`` and the greatest ``value`` of the ``rows`` of its key whose ``time`` is at most its ``at``; null if there is none.

    Both sides are put in one order of time and the greatest value so far is carried along, so the
    work is a sort, whatever the number of matches. A null key or time matches nothing.
    """
    names = probes.columns
    left = probes.select(*on, F.col(at).cast("long").alias("_at"), F.lit(1).alias("_side"), F.lit(None).cast("long").alias("_value"), F.struct(*names).alias("_row"))
    right = rows.select(*on, F.col(time).cast("long").alias("_at"), F.lit(0).alias("_side"), F.col(value).cast("long").alias("_value"), F.lit(None).cast(left.schema["_row"].dataType).alias("_row"))
    known = F.lit(True)
    for key in [*on, "_at"]:
        known = known & F.col(key).isNotNull()
    # Rows at the same time come before probes.
    line = Window.partitionBy(*on).orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, 0)
    found = left.unionByName(right.filter(known)).withColumn("_best", F.when(known, F.max("_value").over(line)))
    return found.filter("_side = 1").select("_row.*", F.col("_best").alias(value))
