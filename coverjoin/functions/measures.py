"""Cost measures: bounds, predictions, and counts of what a plan does."""

from __future__ import annotations

import uuid
from fractions import Fraction
from functools import reduce
from math import ceil, log2, prod

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StructField, StructType

from .. import covers
from ..plans.baselines import fan_outs
from ..plans.grid import SERVER, Meter, local_join, route
from ..plans.hypercube import Instance, shares_for
from ..plans.stats import var_degrees
from ..query import JoinQuery
from ..sources.files import shared_dir
from ..structure import components, least_order, max_degree


def lower_bound(q: JoinQuery, m: float, p: int, rounds: int) -> float:
    """Tuples that some server receives in any plan of so many rounds, on some data."""
    return m / (rounds * p ** float(1 / covers.rho_star(q)))


def output_bound(q: JoinQuery, sizes: dict[str, int]) -> float:
    """Most results for relations of these sizes: their product to the weights of an optimal cover."""
    f = covers.edge_cover(q)
    return prod(max(1, sizes[a.name]) ** float(f[a.name]) for a in q.atoms) if all(sizes[a.name] for a in q.atoms) else 0.0


def predicted_load(case: str, q: JoinQuery, m: float, p: int) -> float:
    """The exponent that each plan reaches, factors left out."""
    k = len(q.vars)
    exponent = {
        "semijoin": Fraction(1),
        "trivial": Fraction(1),
        "one round": 1 / covers.tau_star(q),
        "light": Fraction(2, k),
        "stars": Fraction(2, k),
        "grouped": Fraction(2, k),
        "partnered": Fraction(2, k),
        "opened": Fraction(2, k),
        "whole": 1 / covers.rho_star(q),
    }[case]
    return m / p ** float(exponent)


def slack(load: float, predicted: float, p: int) -> float:
    """Measured over predicted, in units of the logarithm of p."""
    return load / predicted / max(1.0, log2(p))


def replication(meter: Meter, tuples: int) -> DataFrame:
    """All tuples sent, and copies of each."""
    return meter.table().agg(F.sum("tuples").alias("sent")).withColumn("copies", F.col("sent") / max(1, tuples))


def servers_used(meter: Meter) -> DataFrame:
    return meter.table().groupBy("round").agg(F.countDistinct("server").alias("servers"))


def heavy_counts(q: JoinQuery, inst: Instance, p: int, delta: float, m: int) -> DataFrame:
    """For each variable: heavy values, and the most that there can be."""
    parts = []
    for x in q.vars:
        d = var_degrees(q, inst, x).where(F.col("degree") > m / p**delta).agg(F.count(F.lit(1)).alias("heavy"))
        parts.append(d.select(F.lit(x).alias("variable"), "heavy", F.lit(len(q.on(x)) * p**delta).alias("cap")))
    return reduce(DataFrame.unionByName, parts)


def preconditions(q: JoinQuery, m: int, p: int) -> dict[str, bool]:
    return {"m > p^2": m > p * p, "at most two variables an atom": all(len(a.vars) <= 2 for a in q.atoms), "connected": len(components(q)) == 1}


def io_cost(q: JoinQuery, m: float, w: float, b: float) -> dict[str, float | bool]:
    """Block transfers on one machine with memory for w tuples and blocks of b, from as many servers as make a load fit."""
    rho = float(covers.rho_star(q))
    p = max(1, ceil((m / w) ** rho))
    return {"servers": p, "transfers": m**rho / (w ** (rho - 1) * b), "memory suffices": w > m ** (rho / (rho + 1))}


def external_shares(q: JoinQuery, sizes: dict[str, int], w: int) -> dict[str, int]:
    """Shares of so many servers that three quarters of w tuples go to each on average, as loads vary, for the sizes that the
    relations have: raised where that lowers the load most for the copies it makes, to at most as many servers as the cost
    formula says for relations that are all as large as the largest. Where those don't suffice, equal shares of all of them."""
    most = io_cost(q, max(1, *sizes.values()), w, 1)["servers"]
    best = dict.fromkeys(q.vars, 1)

    def load(t: dict[str, int]) -> float:
        return sum(sizes[a.name] / prod(t[v] for v in a.vars) for a in q.atoms)

    while load(best) > 0.75 * w:
        more = [t for x in q.vars if prod((t := best | {x: max(best[x] + 1, best[x] * 9 // 8)}).values()) <= most]
        nxt = min(more, key=lambda t: (load(t) * prod(t.values()) ** 0.5, sorted(t.items())), default=None)
        if nxt is None or load(nxt) >= load(best):
            return shares_for(q, most, "half")
        best = nxt
    return best


def simulate_external(q: JoinQuery, inst: Instance, w: int, b: int, seed: int = 0) -> tuple[DataFrame, DataFrame]:
    """The join on one machine with memory for w tuples: rows are routed to as many servers as make the load fit and
    written in order of the servers, then read back and joined server by server, each task in order of its servers, in a
    number of jobs that doesn't grow with the servers. Result, and blocks moved both ways; a server with more than w tuples
    shows that the memory doesn't suffice for these data."""
    spark = next(iter(inst.values())).sparkSession
    at = f"{shared_dir(spark)}/coverjoin-external-{uuid.uuid4().hex}"
    found = fan_outs(q, inst)
    shares = external_shares(q, {name: n for name, (n, _) in found.items()}, w)
    p = prod(shares.values())
    for a in q.atoms:
        route(inst[a.name], a.vars, shares, seed=seed).repartition(SERVER).sortWithinPartitions(SERVER).write.parquet(f"{at}/{a.name}")
    written = {a.name: spark.read.schema(StructType([*inst[a.name].schema.fields, StructField(SERVER, IntegerType())])).parquet(f"{at}/{a.name}") for a in q.atoms}
    counts = reduce(DataFrame.unionByName, [df.groupBy(SERVER).agg(F.count(F.lit(1)).alias("n")) for df in written.values()])
    loads = counts.groupBy(SERVER).agg(F.sum(F.ceil(F.col("n") / b)).alias("blocks"), F.sum("n").alias("n"))
    blocks, most = loads.agg(F.coalesce(F.sum("blocks"), F.lit(0)), F.coalesce(F.max("n"), F.lit(0))).first()
    tasks = min(p, max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))))
    out = local_join([(written[n], q.atom(n).vars) for n in least_order(q, found)], [SERVER], tasks, given=True).select(*q.head)
    out.write.parquet(f"{at}/out")
    moved = spark.createDataFrame([(2 * blocks, most, p, most <= w)], "blocks long, most long, servers int, fits boolean")
    return spark.read.schema(out.schema).parquet(f"{at}/out"), moved


def replication_or_binary(q: JoinQuery, sizes: dict[str, int], p: int, largest_intermediate: float) -> str:
    """Which plan sends fewer tuples: the grid with its copies, or one join at a time with its largest intermediate."""
    shares = covers.best_shares(q, p, sizes)
    grid = sum(sizes[a.name] * prod(n for x, n in shares.items() if x not in a.vars) for a in q.atoms)
    return "grid" if grid <= sum(sizes.values()) + 2 * largest_intermediate else "binary"


def report(q: JoinQuery) -> dict[str, float]:
    """Cover numbers and degree of a query."""
    return {"k": len(q.vars), "tau": float(covers.tau_star(q)), "rho": float(covers.rho_star(q)), "degree": max_degree(q)}
