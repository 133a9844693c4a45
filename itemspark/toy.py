"""The worked example: six transactions over seven items."""

from __future__ import annotations

from pyspark.sql import SparkSession

from itemspark.baskets import Baskets

#: Fixed values of the example.
ROWS = {1: "ABC", 2: "ACE", 3: "AEFG", 4: "BCEG", 5: "DF", 6: "ACDE"}


def toy(spark: SparkSession) -> Baskets:
    rows = [(t, i) for t, items in ROWS.items() for i in items]
    return Baskets.from_columns(spark.createDataFrame(rows, "tid long, item string"), "tid", "item")
