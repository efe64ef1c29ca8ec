"""SQL surface: a table function that sweeps, an aggregate, and net-flow counting as portable SQL text."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from .functions.udfs import peak_open
from .sources.packages import ship


@udtf(returnType="key string, id bigint, n_overlaps bigint")
class SweepCounts:
    """``sweep_counts(TABLE (points) PARTITION BY key ORDER BY (v, code))`` over rows (key, v, code, side, id).

    Two running numbers and one stored number an open probe; a probe is given out at its end. Codes are those
    of the point order, sides R and S.
    """

    def __init__(self) -> None:
        self.open = self.opened = 0
        self.stored: dict[int, int] = {}

    def eval(self, row):
        start = row["code"] in (1, 3)
        if row["side"] == "S":
            self.open += 1 if start else -1
            self.opened += int(start)
        elif start:
            self.stored[row["id"]] = self.open - self.opened
        else:
            yield row["key"], row["id"], self.stored.pop(row["id"]) + self.opened


def register(spark: SparkSession) -> None:
    """Makes ``sweep_counts`` and ``peak_open`` callable in SQL."""
    ship(spark)
    spark.udtf.register("sweep_counts", SweepCounts)
    spark.udf.register("peak_open", peak_open)


def flow_query(probes: str, counted: str, key: str, start: str = "s", end: str = "e") -> str:
    """Net-flow counting of closed intervals as SQL text over two views; ``key`` is the probes' id column."""
    return f"""
WITH points AS (
  SELECT {start} AS v, 0 AS code, 1 AS ds, 0 AS de FROM {counted}
  UNION ALL SELECT {end}, 1, 0, 1 FROM {counted}
  UNION ALL SELECT {start}, 0, 0, 0 FROM {probes}
  UNION ALL SELECT {end}, 1, 0, 0 FROM {probes}),
collapsed AS (SELECT v, code, sum(ds) AS ds, sum(de) AS de FROM points GROUP BY v, code),
line AS (
  SELECT v, code, sum(ds) OVER (ORDER BY v, code) AS opened, sum(de) OVER (ORDER BY v, code) AS closed FROM collapsed)
SELECT r.{key}, CAST(a.opened - b.closed AS BIGINT) AS n_overlaps
FROM {probes} r JOIN line a ON a.v = r.{end} AND a.code = 1 JOIN line b ON b.v = r.{start} AND b.code = 0
"""
