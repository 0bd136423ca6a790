"""Column functions, SQL functions and table functions for users of the methods."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..plans.ids import id_sequence


def psi_round(x: Column, i: int, eps: float) -> Column:
    """``x`` rounded down to a multiple of the unit of iteration ``i``."""
    r = F.lit((1 - eps) ** (i / 2))
    return F.floor(x / r + F.lit(1e-9)) * r


def top_k_agg(node: Column | str, score: Column | str, k: int) -> Column:
    """Aggregate: best ``k`` (score, node) entries. Gathers a group's rows, so for small groups only."""
    pair = F.struct((-F.col(score) if isinstance(score, str) else -score).alias("s"), (F.col(node) if isinstance(node, str) else node).alias("node"))
    return F.transform(F.slice(F.array_sort(F.collect_list(pair)), 1, k), lambda x: F.struct(x["node"].alias("node"), (-x["s"]).alias("score")))


def weighted_mean(value: str, weight: str) -> Column:
    return F.sum(F.col(value) * F.col(weight)) / F.sum(weight)


@udtf(returnType="pos int, node bigint")
class WalkPositions:
    """walk_positions(path): (position, node) rows."""

    def eval(self, path):
        for i, v in enumerate(path or []):
            yield i, v


@udtf(returnType="round int, lead int, tail int")
class IdSchedule:
    """id_schedule(eta): which identifiers each merge round joins (tail null: passes)."""

    def eval(self, eta: int):
        for r, top in enumerate(id_sequence(eta)[:-1], 1):
            for i in range(1, (top + 1) // 2 + 1):
                yield r, i, top + 1 - i if 2 * i < top + 1 else None


def register(spark: SparkSession) -> None:
    """Temporary SQL functions: degree_bucket, psi_round, walk_positions, id_schedule."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION degree_bucket(d BIGINT) RETURNS INT RETURN CAST(1 + floor(log2(d)) AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION psi_round(x DOUBLE, i INT, eps DOUBLE) RETURNS DOUBLE RETURN floor(x / power(1 - eps, i / 2.0D) + 1e-9D) * power(1 - eps, i / 2.0D)")
    spark.udtf.register("walk_positions", WalkPositions)
    spark.udtf.register("id_schedule", IdSchedule)
