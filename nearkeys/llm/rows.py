"""Numbers for the rows of a table whose ids may repeat."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearkeys import scratch


def numbered(rows: DataFrame) -> tuple[DataFrame, bool]:
    """``rows`` (with a column ``id``) and ``rid``, a number of each row's own; whether that is the id itself.

    Ids that occur once serve as they are (null ids have a null number).  Where any id repeats, all rows are
    written to a scratch table with new numbers, which no rerun of a task can change.
    """
    repeated = rows.filter("id is not null").groupBy("id").count().filter("count > 1")
    if repeated.isEmpty():
        return rows.withColumn("rid", F.col("id")), True
    return scratch.table(rows.withColumn("rid", F.monotonically_increasing_id()), "numbered"), False
