"""The latest earlier row of the same key, for keys that may hold a third of all rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def latest_before(rows: DataFrame, key: str, order: str, offers: Column, offer: Column, width: int, name: str = "before") -> DataFrame:
    """``rows`` with column ``name``: the ``offer`` struct of the row of the largest ``order`` below its own, of the same key, that ``offers``.

    ``offer`` must start with the order column. Rows are dealt by key and range of ``width`` orders: a window looks back
    within the range, and each range's last offer is carried to the next one, so no task gathers a whole hot key. Rows of
    equal order do not see each other. Null keys or orders see nothing and offer nothing.
    """
    cell = F.floor(F.col(order) / width)
    fine = F.coalesce(offers, F.lit(False)) & F.col(key).isNotNull() & F.col(order).isNotNull()
    marked = rows.withColumns({"_cell": cell, "_offer": F.when(fine, offer)})
    lasts = marked.where("_offer is not null").groupBy(key, "_cell").agg(F.max("_offer").alias("_last"))
    cells = marked.select(key, "_cell").distinct().join(lasts, [key, "_cell"], "left")
    back = Window.partitionBy(key).orderBy("_cell").rowsBetween(Window.unboundedPreceding, -1)
    carried = cells.withColumn("_carried", F.max("_last").over(back)).select(F.col(key).alias("_key"), F.col("_cell").alias("_at"), "_carried")
    near = Window.partitionBy(key, "_cell").orderBy(order).rangeBetween(Window.unboundedPreceding, -1)
    seen = marked.withColumn("_near", F.max("_offer").over(near))
    out = seen.join(carried, (seen[key] == carried["_key"]) & (seen["_cell"] == carried["_at"]), "left")
    return out.withColumn(name, F.coalesce("_near", "_carried")).drop("_key", "_at", "_carried", "_near", "_offer", "_cell")
