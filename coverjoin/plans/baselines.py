"""What the method is held against."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..query import Atom, JoinQuery
from ..structure import components, least_order, residual
from .engine import held
from .grid import SERVER, connected_order, multiway_join, place
from .hypercube import Instance
from .semijoin import skew_semijoin
from .stats import heavy_values, split_by_heavy


def binary_steps(q: JoinQuery, inst: Instance, order: list[str] | None = None) -> list[tuple[str, DataFrame]]:
    """One join at a time: the result after each atom."""
    atoms = [q.atom(n) for n in order] if order else [next(a for a in q.atoms if inst[a.name] is df) for df, _ in connected_order([(inst[a.name], a.vars) for a in q.atoms])]
    out, seen, steps = None, set(), []
    for a in atoms:
        on = [v for v in a.vars if v in seen]
        out = inst[a.name] if out is None else out.join(inst[a.name], on) if on else out.crossJoin(inst[a.name])
        seen |= a.set
        steps.append((a.name, out))
    return steps


def fan_outs(q: JoinQuery, inst: Instance) -> dict[str, tuple[int, dict[tuple[str, ...], int]]]:
    """In one job for each atom: its rows, and about how many combinations of values each set of its variables has."""
    sets = {a.name: [on for n in range(1, len(a.vars) + 1) for on in combinations(a.vars, n)] for a in q.atoms}
    asked = [inst[a.name].agg(F.count(F.lit(1)).alias("n"), F.array(*(F.approx_count_distinct(F.struct(*on)) for on in sets[a.name])).alias("d")).select(F.lit(a.name).alias("atom"), "n", "d") for a in q.atoms]
    return {r["atom"]: (r["n"], dict(zip(sets[r["atom"]], r["d"]))) for r in reduce(DataFrame.unionByName, asked).collect()}


def binary_plan(q: JoinQuery, inst: Instance, order: list[str] | None = None) -> DataFrame:
    return binary_steps(q, inst, order)[-1][1].select(*q.head)


def intermediate_sizes(q: JoinQuery, inst: Instance, order: list[str] | None = None) -> DataFrame:
    """step, atom, tuples of the one-join-at-a-time plan."""
    rows = [df.agg(F.count(F.lit(1)).alias("tuples")).select(F.lit(i).alias("step"), F.lit(n).alias("atom"), "tuples") for i, (n, df) in enumerate(binary_steps(q, inst, order), 1)]
    return reduce(DataFrame.unionByName, rows)


def single_server_multiway(q: JoinQuery, inst: Instance) -> DataFrame:
    """The sequential optimal join: everything on one server, variable at a time."""
    return multiway_join([(inst[a.name].withColumn(SERVER, F.lit(0)), a.vars) for a in q.atoms], list(q.vars), 1).select(*q.head)


def gather_all(q: JoinQuery, inst: Instance) -> DataFrame:
    """Everything sent to one server, joined there one at a time."""
    return reduce(lambda d, a: (d[0].join(inst[a.name].coalesce(1), [v for v in a.vars if v in d[1]]), d[1] | a.set), q.atoms[1:], (inst[q.atoms[0].name].coalesce(1), q.atoms[0].set))[0].select(*q.head)


def hash_join(a: DataFrame, b: DataFrame, on: list[str]) -> DataFrame:
    return a.join(b.hint("shuffle_hash"), on)


def broadcast_join(a: DataFrame, b: DataFrame, on: list[str]) -> DataFrame:
    """For a side whose size the caller has checked."""
    return a.join(F.broadcast(b), on)


def heavy_join(left: DataFrame, right: DataFrame, x: str, heavy: DataFrame, p: int, seed: int = 0) -> DataFrame:
    """Rows of both sides that share a heavy value: each value has its own grid of servers, as large as its part of all
    results; rows of one side are dealt over rows of the grid, those of the other over its columns."""
    keys = heavy.select(F.col("value").alias(x))
    sides = [df.join(F.broadcast(keys), x, "left_semi") for df in (left, right)]
    many = [df.groupBy(x).agg(F.count(F.lit(1)).alias(n)) for df, n in zip(sides, ("n_left", "n_right"))]
    groups = many[0].join(many[1], x).withColumn("part", F.col("n_left") * F.col("n_right") / F.sum(F.col("n_left") * F.col("n_right")).over(Window.partitionBy()))
    size = F.greatest(F.lit(1.0), F.col("part") * p)
    wide = F.greatest(F.lit(1.0), F.least(size, F.round(F.sqrt(size * F.col("n_left") / F.col("n_right")))))
    groups = groups.withColumn("_rows", wide.cast("int")).withColumn("_columns", F.greatest(F.lit(1), F.floor(size / wide)).cast("int"))
    before = Window.orderBy(x).rowsBetween(Window.unboundedPreceding, -1)  # a row for each heavy value
    groups = groups.withColumn("_base", F.coalesce(F.sum(F.col("_rows") * F.col("_columns")).over(before), F.lit(0)).cast("int")).select(x, "_rows", "_columns", "_base")
    placed = []
    for df, own, other, step, copy in ((sides[0], "_rows", "_columns", F.col("_columns"), F.lit(1)), (sides[1], "_columns", "_rows", F.lit(1), F.col("_columns"))):
        at = F.pmod(F.xxhash64(*df.columns, F.lit(seed)), F.col(own).cast("long")).cast("int")
        spread = df.join(F.broadcast(groups), x).withColumn("_copy", F.explode(F.sequence(F.lit(0), F.col(other) - 1)))
        placed.append(place(spread.withColumn(SERVER, F.col("_base") + at * step + F.col("_copy") * copy).select(SERVER, *df.columns), p))
    return placed[0].join(placed[1], [SERVER, x]).drop(SERVER)


def chain_join(q: JoinQuery, inst: Instance, p: int) -> DataFrame:
    """A chain by the light and the heavy values of each joint: light by hash, heavy by a grid for each value, after a
    semi-join has left what can meet. (A reconstruction: the steps of the earlier method aren't given.)"""
    m = max(df.count() for df in inst.values())
    out, seen = inst[q.atoms[0].name], set(q.atoms[0].vars)
    for a in q.atoms[1:]:
        (x,) = [v for v in a.vars if v in seen]
        heavy = heavy_values(JoinQuery.of("j", [a]), {a.name: inst[a.name]}, x, m / p).select("value")
        light, rest = split_by_heavy(inst[a.name], x, heavy)
        light_left, rest_left = split_by_heavy(out, x, heavy)
        near = skew_semijoin(rest, rest_left.select(x).distinct(), [x])
        out = light_left.join(light, x).unionByName(heavy_join(rest_left, near, x, heavy, p))
        seen |= a.set
    return out.select(*q.head)


def cycle_join(q: JoinQuery, inst: Instance, p: int) -> DataFrame:
    """A cycle by the light and the heavy values of one variable: heavy values leave a chain, light ones a plain join, each
    part in the order that keeps its intermediates small. (A reconstruction, as above.)"""
    found = fan_outs(q, inst)
    m = max(n for n, _ in found.values())
    x = q.vars[0]
    heavy = held(heavy_values(q, inst, x, m / p ** (1 / len(q.vars))).select("value"))
    if heavy.isEmpty():
        return binary_plan(q, inst, least_order(q, found))
    parts = []
    for i in (0, 1):
        own = {a.name: split_by_heavy(inst[a.name], x, heavy)[i] if x in a.vars else inst[a.name] for a in q.atoms}
        parts.append(binary_plan(q, own, least_order(q, fan_outs(q, own))))
    return parts[0].unionByName(parts[1])


def residual_by_components(q: JoinQuery, inst: Instance, x: str) -> DataFrame:
    """Without splitting by degree: for every value of x the components of what is left, one after the other, multiplied."""
    rest = residual(q, [x])
    own = {a.name: inst[a.name] for a in q.atoms}
    out, seen = None, {x}
    for c in components(JoinQuery("r", tuple(a for a in rest.atoms if a.vars), tuple(v for v in rest.head))):
        part = binary_plan(JoinQuery("c", tuple(q.atom(a.name) for a in c.atoms), tuple(dict.fromkeys(v for a in c.atoms for v in q.atom(a.name).vars))), own)
        on = [v for v in part.columns if v in seen]
        out = part if out is None else out.join(part, on) if on else out.crossJoin(part)
        seen |= set(part.columns)
    return out.select(*q.head)


def keyed_join(big: DataFrame, others: list[tuple[DataFrame, list[str]]]) -> DataFrame:
    """A relation joined with others by their keys: each adds columns, never rows."""
    return reduce(lambda df, o: df.join(o[0], o[1]), others, big)


def arrow_collect(df: DataFrame) -> pa.Table:
    """A small result as an Arrow table."""
    return df.toArrow()
