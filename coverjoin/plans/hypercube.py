"""The one-round grid join: every tuple goes to all servers that agree with its hashed values."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction
from functools import reduce
from itertools import combinations
from math import prod

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import covers
from ..query import JoinQuery
from ..structure import least_order
from .grid import SERVER, Meter, coordinate, local_join, multiway_join, route

Instance = dict[str, DataFrame]
#: Copies of tuples beyond which the servers of one grid are put together in slabs, where that sends at most half as many.
MOST_COPIES = 20_000_000


def shares_for(q: JoinQuery, p: int, cover: str | dict = "optimal", sizes: dict[str, int] | None = None) -> dict[str, int]:
    """Whole shares: from an optimal vertex cover, from 1/2 everywhere, from given weights, or for given sizes."""
    if cover == "sizes":
        return covers.best_shares(q, p, sizes or {})
    f = covers.vertex_cover(q) if cover == "optimal" else dict.fromkeys(q.vars, Fraction(1, 2)) if cover == "half" else {x: Fraction(cover.get(x, 0)) for x in q.vars}
    return covers.round_shares(q, covers.cover_shares(q, f, p), p, sizes)


@dataclass(frozen=True)
class Counted:
    """Of each atom and variable that was asked for: facts by slab, if the variable's values were dealt over p slabs, and about
    how many values there are."""

    loads: dict[tuple[str, str], list[int]]
    values: dict[tuple[str, str], int]

    def size(self, name: str) -> int:
        return next((sum(n) for (a, _), n in self.loads.items() if a == name), 0)


def counted(q: JoinQuery, inst: Instance, p: int, shares: dict[str, int], seed: int = 0) -> Counted | None:
    """One job for a grid that sends copies; none for a grid where each fact goes to one server."""
    if all(shares.get(v, 1) == 1 or v in a.vars for a in q.atoms for v in q.vars):
        return None
    asked = [inst[a.name].groupBy(coordinate(v, p, seed).alias("slab")).agg(F.count(F.lit(1)).alias("n"), F.approx_count_distinct(v).alias("d")).select(F.lit(a.name).alias("atom"), F.lit(v).alias("v"), "slab", "n", "d") for a in q.atoms for v in a.vars]
    out = Counted({}, {})
    for r in reduce(DataFrame.unionByName, asked).collect():
        at = r["atom"], r["v"]
        out.loads.setdefault(at, [0] * p)[r["slab"]] = r["n"]
        out.values[at] = out.values.get(at, 0) + r["d"]
    return out


def slabs(q: JoinQuery, inst: Instance, p: int, shares: dict[str, int], seed: int = 0, found: Counted | None = None) -> dict[str, int]:
    """Shares to place by where the grid would send very many copies: servers that differ only in other dimensions than one
    stand together, so a tuple that several of them need is sent to them once, and that dimension is cut finer, into p slabs.
    What each slab would get is counted; one whose load is above the grid's average, as by a frequent value, rules it out."""
    found = found or counted(q, inst, p, shares, seed)
    if found is None:
        return shares
    cut = [v for v in q.vars if shares.get(v, 1) > 1]
    size = {a.name: found.size(a.name) for a in q.atoms}
    sent = sum(size[a.name] * prod(shares[v] for v in cut if v not in a.vars) for a in q.atoms)
    if sent <= MOST_COPIES:
        return shares
    best, least = shares, sent / 2
    for x in cut:
        rest = sum(size[a.name] for a in q.atoms if x not in a.vars)
        own = [sum(n) for n in zip(*(found.loads.get((a.name, x), [0] * p) for a in q.on(x)))]
        if max(own) + rest <= sent / p and sum(own) + rest * p < least:
            best, least = dict.fromkeys(q.vars, 1) | {x: p}, sum(own) + rest * p
    return best


def local_order(q: JoinQuery, shares: dict[str, int], found: Counted | None) -> list[str] | None:
    """The order in which a server joins its atoms, so that it makes few rows in between: two atoms that share a frequent value
    would make the product of its lists before a third one thins them out."""
    if found is None:
        return None
    known = {}
    for a in q.atoms:
        n = found.size(a.name) / prod(shares.get(v, 1) for v in a.vars)
        one = {v: found.values.get((a.name, v), 0) / shares.get(v, 1) for v in a.vars}
        known[a.name] = n, {on: min(n, prod(one[v] for v in on)) for k in range(1, len(a.vars) + 1) for on in combinations(a.vars, k)}
    return least_order(q, known)


def hypercube_join(q: JoinQuery, inst: Instance, p: int, cover: str | dict = "optimal", shares: dict[str, int] | None = None, seed: int = 0, local: str = "catalyst", meter: Meter | None = None, round: int = 1) -> DataFrame:
    """The full join in one round; seed, p and shares change loads, never the result."""
    shares = shares or shares_for(q, p, cover)
    found = counted(q, inst, p, shares, seed)
    shares = slabs(q, inst, p, shares, seed, found)
    routed = [(route(inst[a.name], a.vars, shares, seed=seed), a.vars) for a in q.atoms]
    if meter is not None:
        for a, (df, _) in zip(q.atoms, routed):
            meter.add(round, a.name, df)
    if local == "multiway":
        return multiway_join(routed, list(q.vars), p).select(*q.head)
    order = local_order(q, shares, found)
    if order:
        routed = [routed[[a.name for a in q.atoms].index(n)] for n in order]
    return local_join(routed, [SERVER], p, given=bool(order)).select(*q.head)
