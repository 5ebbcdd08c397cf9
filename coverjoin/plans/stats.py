"""Degrees, heavy values and their publication."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..query import JoinQuery
from .hypercube import Instance


def column_degrees(df: DataFrame, x: str) -> DataFrame:
    """value, degree: how often each value stands in one column of a relation."""
    return df.groupBy(F.col(x).alias("value")).agg(F.count(F.lit(1)).alias("degree"))


def var_degrees(q: JoinQuery, inst: Instance, x: str) -> DataFrame:
    """value, degree: the greatest over all atoms on the variable."""
    parts = [column_degrees(inst[a.name], x) for a in q.on(x)]
    return reduce(DataFrame.unionByName, parts).groupBy("value").agg(F.max("degree").alias("degree"))


def tuple_degrees(df: DataFrame, columns: list[str]) -> DataFrame:
    return df.groupBy(*columns).agg(F.count(F.lit(1)).alias("degree"))


def relation_sizes(q: JoinQuery, inst: Instance) -> DataFrame:
    return reduce(DataFrame.unionByName, [inst[a.name].agg(F.count(F.lit(1)).alias("tuples")).select(F.lit(a.name).alias("relation"), "tuples") for a in q.atoms])


def sizes(q: JoinQuery, inst: Instance) -> dict[str, int]:
    return {r["relation"]: r["tuples"] for r in relation_sizes(q, inst).collect()}


def heavy_values(q: JoinQuery, inst: Instance, x: str, threshold: float) -> DataFrame:
    """Values of a variable whose degree is above the threshold, with it: at most (atoms on x) * m / threshold rows."""
    return var_degrees(q, inst, x).where(F.col("degree") > F.lit(float(threshold)))


def heavy_candidates(df: DataFrame, x: str, threshold: float, bits: int = 16) -> DataFrame:
    """Heavy values of one column without a full group-by: counters by hash rule values out in a first scan, a second scan
    counts exactly the values that are left. Counters are 2**bits numbers, whatever the size of the data."""
    cell = F.pmod(F.xxhash64(x), F.lit(1 << bits))
    full = df.groupBy(cell.alias("_cell")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > threshold).select("_cell")
    return column_degrees(df.withColumn("_cell", cell).join(F.broadcast(full), "_cell", "left_semi"), x).where(F.col("degree") > threshold)


def skew_free_report(q: JoinQuery, inst: Instance, shares: dict[str, int]) -> DataFrame:
    """For every atom and set of its variables: the greatest degree, the most that the shares allow, and whether it holds."""
    n = sizes(q, inst)
    rows = []
    for a in q.atoms:
        for columns in [[v] for v in a.vars] + ([list(a.vars)] if len(a.vars) > 1 else []):
            most = max(n.values()) / reduce(lambda s, v: s * shares[v], columns, 1)
            d = tuple_degrees(inst[a.name], columns).agg(F.coalesce(F.max("degree"), F.lit(0)).alias("degree"))
            rows.append(d.select(F.lit(a.name).alias("relation"), F.lit(",".join(columns)).alias("columns"), "degree", F.lit(most).alias("allowed"), (F.col("degree") <= most).alias("holds")))
    return reduce(DataFrame.unionByName, rows)


def split_by_heavy(df: DataFrame, x: str, heavy: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The light and the heavy part of a relation by one column; heavy has a column value and is small by its threshold."""
    keys = F.broadcast(heavy.select(F.col("value").alias(x)))
    return df.join(keys, x, "left_anti"), df.join(keys, x, "left_semi")
