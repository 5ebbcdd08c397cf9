"""What SQL users call, and tables that bounds are reached on: a table function, a sketch, a histogram, a data source."""

from __future__ import annotations

from collections.abc import Iterator
from math import floor, prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.functions import udtf

from .. import covers
from ..plans.grid import Meter
from ..query import JoinQuery


@udtf(returnType="server int")
class GridCells:
    """Servers that get a copy: a server's number so far, and the sizes and steps of the dimensions that a row leaves open."""

    def eval(self, base: int, sizes: list[int], steps: list[int]) -> Iterator[tuple[int]]:
        if base is None or sizes is None or steps is None:
            return
        cells = [base]
        for size, step in zip(sizes, steps):
            cells = [c + i * step for c in cells for i in range(size)]
        for c in cells:
            yield (c,)


def register(spark: SparkSession) -> None:
    """``grid_cells`` for SQL (``FROM t, LATERAL grid_cells(...)``) and the format ``worst_case``."""
    spark.udtf.register("grid_cells", GridCells)
    spark.dataSource.register(WorstCase)


def heavy_sketch(df: DataFrame, x: str, threshold: int, most: int = 4096) -> DataFrame:
    """Values that may be in more facts than the threshold, with their estimated number, by a frequent-items sketch: one row
    of at most ``most`` items a task, whatever the size of the data. For columns with at most ``most`` heavy values."""
    items = df.agg(F.expr(f"approx_top_k({x}, {min(most // 4, 1024)}, {most})").alias("top")).select(F.inline("top"))
    return items.where(F.col("count") > threshold).select(F.col("item").alias("value"), F.col("count").alias("degree"))


def load_histogram(meter: Meter, bins: int = 10) -> DataFrame:
    """How the tuples of each round lie over the servers: centres of bins and servers in each."""
    each = meter.table().groupBy("round", "server").agg(F.sum("tuples").cast("double").alias("tuples"))
    return each.groupBy("round").agg(F.histogram_numeric("tuples", F.lit(bins)).alias("h")).select("round", F.inline("h")).select("round", F.col("x").alias("tuples"), F.col("y").alias("servers"))


def domains(q: JoinQuery, m: int) -> dict[str, int]:
    """Values of each variable with which full relations of at most m facts have the most results: m to the power of the
    variable's weight in an optimal packing of variables."""
    return {x: max(1, floor(m ** float(w) + 1e-9)) for x, w in covers.vertex_packing(q).items()}


class WorstCase(DataSource):
    """Relations on which a query has the most results that their sizes allow. Options: atoms (the query's text), atom (whose
    relation), m (its size at most) and slices (of the first variable)."""

    @classmethod
    def name(cls) -> str:
        return "worst_case"

    def _atom(self):
        q = JoinQuery.of("w", self.options["atoms"])
        return q, q.atom(self.options["atom"])

    def schema(self) -> str:
        return ", ".join(f"`{v}` long" for v in self._atom()[1].vars)

    def reader(self, schema) -> DataSourceReader:
        q, a = self._atom()
        size = domains(q, int(self.options["m"]))
        return _Grid([size[v] for v in a.vars], int(self.options.get("slices", "8")))


class _Grid(DataSourceReader):
    """All combinations of values 0 to each size, sliced by the first."""

    def __init__(self, sizes: list[int], slices: int):
        self.sizes, self.slices = sizes, max(1, min(slices, sizes[0]))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.slices)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        first, *others = self.sizes
        rest = prod(others)
        for x in range(partition.value, first, self.slices):
            for n in range(rest):
                row = [x]
                for size in others:
                    n, v = divmod(n, size)
                    row.append(v)
                yield tuple(row)


def worst_case(spark: SparkSession, q: JoinQuery, m: int) -> dict[str, DataFrame]:
    """The relations of a query on which it has the most results."""
    register(spark)
    atoms = ", ".join(f"{a.name}({', '.join(a.vars)})" for a in q.atoms)
    return {a.name: spark.read.format("worst_case").options(atoms=atoms, atom=a.name, m=m).load() for a in q.atoms}
