"""Semi-joins that skew doesn't hurt, and the reductions made of them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..query import JoinQuery
from ..structure import absorb, guard_atom
from .grid import SERVER, Meter, coordinate, everywhere, place
from .hypercube import Instance
from .stats import heavy_values


def skew_semijoin(guard: DataFrame, filt: DataFrame, on: list[str], heavy: DataFrame | None = None, p: int | None = None, meter: Meter | None = None, round: int = 1, label: str = "guard") -> DataFrame:
    """Rows of guard with a partner in filt. Light values meet by a shuffle; heavy ones (value, by the first column of on)
    stay where they are and the few partners come to them. With p, light values meet at servers, which a meter counts."""
    filt = filt.select(*on)
    if heavy is None:
        return _at_servers(guard, filt, on, p, meter, round, label)
    keys = F.broadcast(heavy.select(F.col("value").alias(on[0])))
    light = _at_servers(guard.join(keys, on[0], "left_anti"), filt.join(keys, on[0], "left_anti"), on, p, meter, round, label)
    near = filt.join(keys, on[0], "left_semi")
    if meter is not None and p and len(on) == 1:
        meter.add(round, f"{label}, heavy filter", everywhere(near, p))
    # one column: at most one partner a heavy value, so it can be sent everywhere; pairs could be many
    return light.unionByName(guard.join(keys, on[0], "left_semi").join(F.broadcast(near) if len(on) == 1 else near, on, "left_semi")).select(*guard.columns)


def _at_servers(guard: DataFrame, filt: DataFrame, on: list[str], p: int | None, meter: Meter | None, round: int, label: str) -> DataFrame:
    if not p:
        return guard.join(filt, on, "left_semi")
    sides = [df.withColumn(SERVER, coordinate(on[0], p, round)) for df in (guard, filt)]
    if meter is not None:
        for name, df in zip((label, f"{label}, filter"), sides):
            meter.add(round, name, df)
    return place(sides[0], p).join(place(sides[1], p), [SERVER, *on], "left_semi").select(*guard.columns)


def two_way_semijoin(left: DataFrame, middle: DataFrame, right: DataFrame, x: str, y: str, p: int, m: int | None = None, meter: Meter | None = None) -> DataFrame:
    """left(x), middle(x, y), right(y): two rounds, each with a load of m / p for any skew."""
    m = m or max(left.count(), middle.count(), right.count())
    q = JoinQuery.of("w", [("s", (x, y))])

    def heavy(df: DataFrame, v: str) -> DataFrame:
        return heavy_values(q, {"s": df}, v, m / p)

    first = skew_semijoin(middle, left, [x], heavy(middle, x), p, meter, 1)
    return skew_semijoin(first, right, [y], heavy(first, y), p, meter, 2)


def guarded_join(q: JoinQuery, inst: Instance, p: int, m: int | None = None) -> DataFrame:
    """A query with one atom over all variables: that atom, filtered by the others one by one."""
    guard = guard_atom(q)
    if guard is None:
        raise ValueError("no atom has all variables")
    out = inst[guard.name]
    for a in q.atoms:
        if a.name != guard.name:
            heavy = heavy_values(JoinQuery.of("g", [guard]), {guard.name: out}, a.vars[0], m / p) if m else None
            out = skew_semijoin(out, inst[a.name], list(a.vars), heavy)
    return out.select(*q.head)


def reduce_all(q: JoinQuery, inst: Instance, p: int, m: int | None = None, meter: Meter | None = None) -> tuple[JoinQuery, Instance]:
    """The atoms that no other contains, each filtered by the atoms it absorbs; a meter has them as rounds -2 and -1."""
    kept, hosts = absorb(q)
    out, done = {a.name: inst[a.name] for a in kept.atoms}, {}
    for name, near in hosts.items():
        small = q.atom(name)
        for host in near:
            if not small.vars:
                out[host] = out[host].join(F.broadcast(inst[name].limit(1)).select(F.lit(1).alias("_any")), how="left_semi")
                continue
            heavy = heavy_values(JoinQuery.of("h", [kept.atom(host)]), {host: out[host]}, small.vars[0], m / p) if m else None
            done[host] = done.get(host, 0) + 1
            out[host] = skew_semijoin(out[host], inst[name], list(small.vars), heavy, p if m else None, meter, min(2, done[host]) - 3, f"{host} by {name}")
    return kept, out
