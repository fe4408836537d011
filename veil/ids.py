"""Row ids: the next numbers of a counter, given out without a shuffle.

A table written as files numbers its rows by (file's first number + row's place in its file); both survive retries, other
split sizes and filters. A column's id is (column ordinal << 48) + row number, so one key serves a whole database, no two
columns share an id, and a column's ids are consecutive, which is what telescoping and range folding want.
"""

from __future__ import annotations

import json
from pathlib import Path

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ROW_BITS = 48
RID = "rid"


def numbered(files: DataFrame, start: int = 0) -> tuple[DataFrame, int]:
    """A table read from Parquet files, with ``rid`` from start on, and the next free number.

    The list of files comes to the driver: bounded by their number, not by rows.
    """
    d = files.select("*", F.col("_metadata.file_path").alias("veil_file"), F.col("_metadata.row_index").alias("veil_place"))
    counts = d.groupBy("veil_file").count().orderBy("veil_file").collect()
    first, rows = start, []
    for r in counts:
        rows.append((r.veil_file, first))
        first += r["count"]
    offsets = files.sparkSession.createDataFrame(rows, "veil_file string, veil_first bigint")
    d = d.join(F.broadcast(offsets), "veil_file")
    return d.withColumn(RID, F.col("veil_first") + F.col("veil_place")).drop("veil_file", "veil_place", "veil_first"), first


class IdLedger:
    """The next free row number of each table under a key; numbers are never given out twice, not even after deletes."""

    def __init__(self, path: str | None = None):
        self.path, self.next = path, {}
        if path and Path(path).exists():
            self.next = json.loads(Path(path).read_text())

    def reserve(self, table: str, n: int) -> int:
        """The first of n numbers. One number stays unused behind them: telescoping takes the id after the last one."""
        start = self.next.get(table, 0)
        if start + n + 1 >= 1 << ROW_BITS:
            raise OverflowError("ids of this table are used up; use a new key")
        self.next[table] = start + n + 1
        if self.path:
            Path(self.path).write_text(json.dumps(self.next))
        return start


def assert_unique(df: DataFrame, name: str = RID) -> None:
    n, d = df.agg(F.count(name), F.count_distinct(name)).first()
    if n != d:
        raise ValueError("an id occurs twice under one key")
