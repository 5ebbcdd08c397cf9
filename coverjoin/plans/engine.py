"""The multi-round join: heavy and light values of every variable apart, each combination by the plan that its shape allows.

One plan is built for a whole combination: its tuples of heavy values are data (a small table with one server group a
row), not a loop. Combinations are disjoint, so results are united without a distinct.
"""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction
from functools import reduce
from itertools import combinations
from math import ceil, floor, prod

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .. import covers
from ..query import Atom, JoinQuery
from ..structure import absorb, components, is_simple, isolated_vars, residual, restrict
from .grid import SERVER, Meter, coordinate, everywhere, local_join, route
from .hypercube import Instance, hypercube_join, shares_for
from .semijoin import reduce_all, skew_semijoin
from .stats import column_degrees, heavy_values, sizes

#: Variables beyond which combinations are refused: their number doubles with each.
MOST_VARS = 12
#: Rows of a table that may be sent everywhere or numbered on one task. The paper's thresholds keep far below; a caller's may not.
MOST_ROWS = 1_000_000


@dataclass(frozen=True)
class Options:
    """p servers; a threshold in tuples in place of the paper's; which packing; how servers join; the meter of loads."""

    p: int
    seed: int = 0
    threshold: float | None = None
    prefer: str = "zeros"
    local: str = "catalyst"
    meter: Meter | None = None
    forced: str | None = None  # a case to use wherever its conditions hold
    c: float = 1.0  # the constant in group sizes

    def at(self, round: int, label: str, df: DataFrame) -> None:
        """Count what a round sends; df is the very table that is placed or broadcast, with its servers."""
        if self.meter is not None:
            self.meter.add(round, label, df)


_HELD: list[DataFrame] = []


def held(df: DataFrame) -> DataFrame:
    """Keep a table that a plan reads again and again, until release()."""
    _HELD.append(df.persist())
    return df


def release() -> None:
    """Give back what the plans made so far keep; their results are computed anew if they are asked for again."""
    while _HELD:
        _HELD.pop().unpersist()


@dataclass(frozen=True)
class Heavy:
    """Heavy values of every variable, as small tables, how many there are, and which combinations have tuples everywhere."""

    values: dict[str, DataFrame]
    counts: dict[str, int]
    flagged: Instance
    patterns: dict[str, dict[tuple[bool, ...], int]]

    def instance(self, q: JoinQuery, chosen: frozenset[str]) -> Instance:
        """The facts whose heavy values stand exactly at the chosen variables."""
        out = {}
        for a in q.atoms:
            df = self.flagged[a.name]
            for v in a.vars:
                if self.any_heavy(v):
                    flag = F.col(f"_heavy_{v}")
                    df = df.where(flag if v in chosen else ~flag)
            out[a.name] = df.select(*a.vars)
        return out

    def any_heavy(self, x: str) -> bool:
        return bool(self.counts.get(x))

    def facts(self, a: Atom, chosen: frozenset[str]) -> int:
        """Facts of an atom whose heavy values stand exactly at the chosen variables."""
        return self.patterns[a.name].get(tuple(v in chosen for v in a.vars), 0)

    def configurations(self, q: JoinQuery, among: tuple[str, ...] | None = None) -> list[frozenset[str]]:
        """Sets of heavy variables under which no relation is empty; with among, only those of these variables."""
        free = among if among is not None else q.vars
        if len(free) > MOST_VARS:
            raise ValueError(f"{len(free)} variables would make 2**{len(free)} combinations")
        out = []
        for n in range(len(free) + 1):
            for c in combinations(free, n):
                chosen = frozenset(c)
                if all(any(k for pattern, k in self.patterns[a.name].items() if all(v not in free or h == (v in chosen) for v, h in zip(a.vars, pattern))) for a in q.atoms):
                    out.append(chosen)
        return out


def find_heavy(q: JoinQuery, inst: Instance, threshold: float | dict[str, float], among: tuple[str, ...] | None = None, known: dict[str, int] | None = None) -> Heavy:
    """The round of statistics: two jobs that run while the plan is made, one where no value is heavy. What comes to the
    driver is a count for each variable and for each atom and pattern of heavy positions; known has sizes of relations."""
    free = among if among is not None else q.vars
    limit = threshold if isinstance(threshold, dict) else dict.fromkeys(q.vars, threshold)
    values = {x: held(heavy_values(q, inst, x, limit[x]).select("value")) for x in free}
    each = [df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(x).alias("x"), "n") for x, df in values.items()]
    counts = {r["x"]: r["n"] for r in reduce(DataFrame.unionByName, each).collect()}
    for x, n in counts.items():
        if n > MOST_ROWS:
            raise ValueError(f"{n} heavy values of {x}: the threshold is too low")
    if known and not any(counts.values()):
        return Heavy(values, counts, dict(inst), {a.name: {(False,) * len(a.vars): known[a.name]} for a in q.atoms})
    flagged, counted = {}, []
    for a in q.atoms:
        df = inst[a.name]
        for v in a.vars:
            flag = f"_heavy_{v}"
            df = df.join(F.broadcast(values[v].select(F.col("value").alias(v), F.lit(True).alias(flag))), v, "left").withColumn(flag, F.coalesce(flag, F.lit(False))) if counts.get(v) else df.withColumn(flag, F.lit(False))
        flagged[a.name] = df
        counted.append(df.groupBy(F.array(*(f"_heavy_{v}" for v in a.vars)).alias("pattern")).agg(F.count(F.lit(1)).alias("n")).select(F.lit(a.name).alias("atom"), "pattern", "n"))
    patterns: dict[str, dict[tuple[bool, ...], int]] = {a.name: {} for a in q.atoms}
    for r in reduce(DataFrame.unionByName, counted).collect():
        patterns[r["atom"]][tuple(r["pattern"])] = r["n"]
    return Heavy(values, counts, flagged, patterns)


def _empty(q: JoinQuery, inst: Instance) -> DataFrame:
    df = inst[q.atoms[0].name].select().limit(0)
    kinds = {v: inst[a.name].schema[v].dataType for a in q.atoms for v in a.vars}
    return df.select(*(F.lit(None).cast(kinds[v]).alias(v) for v in q.head))


def _united(q: JoinQuery, inst: Instance, parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts) if parts else _empty(q, inst)


def _small(df: DataFrame, rows: int) -> DataFrame:
    """A side of a join that is sent everywhere while its counted rows allow that."""
    return F.broadcast(df) if rows <= MOST_ROWS else df


def _natural(parts: list[tuple[DataFrame, tuple[str, ...], int]]) -> DataFrame:
    """Tables of heavy values joined on what they share; those that share nothing make a product."""
    out, seen = None, set()
    left = list(parts)
    while left:
        df, vars, rows = nxt = max(left, key=lambda part: len(seen & set(part[1])))
        left.remove(nxt)
        if out is None:
            out = df
        elif on := [v for v in vars if v in seen]:
            out = out.join(_small(df, rows), on)
        else:
            out = out.crossJoin(_small(df, rows))
        seen |= set(vars)
    return out


def heavy_tuples(q: JoinQuery, inst: Instance, chosen: frozenset[str], heavy: Heavy, checked: bool = False) -> DataFrame:
    """All tuples of heavy values that the atoms between heavy variables allow, with a number (gid): O(p) rows or so by the
    paper's thresholds, numbered on one task. With another threshold they are counted first (checked)."""
    inner = [(inst[a.name], a.vars, heavy.facts(a, chosen)) for a in q.atoms if a.set <= chosen]
    covered = {v for _, vs, _ in inner for v in vs}
    lone = [(heavy.values[x].select(F.col("value").alias(x)), (x,), heavy.counts[x]) for x in sorted(chosen - covered)]
    out = _natural(inner + lone)
    if checked and (n := out.count()) > MOST_ROWS:
        raise ValueError(f"{n} tuples of heavy values: the threshold is too low")
    return out.withColumn("gid", F.row_number().over(Window.orderBy(*sorted(chosen))) - 1)


def allocate(tuples: DataFrame, sizes_by: dict[str, F.Column | int]) -> DataFrame:
    """Each tuple's own group of servers: its dimensions as columns _dim_x, its size, and where it starts."""
    out = tuples
    for x, n in sizes_by.items():
        out = out.withColumn(f"_dim_{x}", (F.lit(n) if isinstance(n, int) else n).cast("int"))
    size = reduce(lambda s, x: s * F.col(f"_dim_{x}"), sizes_by, F.lit(1))
    before = Window.orderBy("gid").rowsBetween(Window.unboundedPreceding, -1)
    return out.withColumn("size", size).withColumn("base", F.coalesce(F.sum("size").over(before), F.lit(0)).cast("int"))


def _residual_parts(q: JoinQuery, inst: Instance, chosen: frozenset[str], tuples: DataFrame) -> tuple[dict[str, DataFrame], dict[str, tuple[DataFrame, tuple[str, ...]]]]:
    """By group: the values each light variable may take (where atoms with heavy ends bound it), and the light-light facts
    that agree with them."""
    bound: dict[str, DataFrame] = {}
    keys = F.broadcast(tuples)
    for a in q.atoms:
        light = [v for v in a.vars if v not in chosen]
        if len(light) == 1 and len(a.vars) > 1:
            own = [v for v in a.vars if v in chosen]
            near = inst[a.name].join(keys.select("gid", *own), own).select("gid", *light).distinct()
            bound[light[0]] = bound[light[0]].join(near, ["gid", light[0]]) if light[0] in bound else near
    parts: dict[str, tuple[DataFrame, tuple[str, ...]]] = {}
    for a in q.atoms:
        if set(a.vars) & chosen:
            continue
        x, y = a.vars
        df = inst[a.name]
        if x in bound and y in bound:
            df = df.join(bound[x], x).join(bound[y], ["gid", y])
        elif x in bound or y in bound:
            one = x if x in bound else y
            df = df.join(bound[one], one)
        else:
            df = df.crossJoin(F.broadcast(tuples.select("gid")))  # every group needs the whole relation
        parts[a.name] = (df.select("gid", x, y), a.vars)
    return bound, parts


def _in_groups(q: JoinQuery, inst: Instance, chosen: frozenset[str], groups: DataFrame, bound: dict[str, DataFrame], parts: dict[str, tuple[DataFrame, tuple[str, ...]]], dims: list[str], o: Options, round: int) -> DataFrame:
    """The last round: a grid inside each group, a join at each server, heavy values put back by group number."""
    touched = {v for _, vs in parts.values() for v in vs}
    ready = dict(parts) | {f"values of {x}": (df, (x,)) for x, df in bound.items() if x not in touched}
    place_by = F.broadcast(groups.select("gid", "base", *(f"_dim_{x}" for x in dims)))
    routed = []
    for name, (df, vars) in ready.items():
        sent = route(df.join(place_by, "gid"), vars, {x: F.col(f"_dim_{x}") for x in dims}, F.col("base"), o.seed)
        o.at(round, name, sent)
        routed.append((sent.select(SERVER, "gid", *vars), vars))
    o.at(round, "heavy tuples", everywhere(groups, o.p))
    out = local_join(routed, [SERVER, "gid"], o.p) if routed else groups.select("gid")
    return out.join(F.broadcast(groups.select("gid", *sorted(chosen))), "gid").select(*q.head)


def heavier(q: JoinQuery, inst: Instance, values: dict[str, DataFrame], threshold: float) -> dict[str, DataFrame]:
    """Values that only a lower threshold makes heavy, for the variables that have some."""
    more = {v: heavy_values(q, inst, v, threshold).select("value").join(F.broadcast(values[v]), "value", "left_anti") for v in q.vars}
    more = {v: held(df) for v, df in more.items()}
    counted = [df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(v).alias("v"), "n") for v, df in more.items()]
    some = {r["v"] for r in reduce(DataFrame.unionByName, counted).collect() if r["n"]}
    return {v: df for v, df in more.items() if v in some}


def run_trivial(q: JoinQuery, inst: Instance) -> DataFrame:
    """One binary atom as it is, or unary atoms on one variable intersected."""
    first, *others = q.atoms
    return reduce(lambda df, a: df.join(inst[a.name], list(a.vars), "left_semi"), others, inst[first.name]).select(*q.head)


def run_light(q: JoinQuery, inst: Instance, o: Options, weight: dict[str, Fraction] | None = None, round: int = 1) -> DataFrame:
    """All values light: one round by the variables' weights (1/2 each where the packing is tight). Where there are slack
    variables, their dimensions are one side of the grid and those of the tight part the other."""
    cover = weight or dict.fromkeys(q.vars, Fraction(1, 2))
    return hypercube_join(q, inst, o.p, cover, seed=o.seed, local=o.local, meter=o.meter, round=round)


def run_stars(q: JoinQuery, inst: Instance, chosen: frozenset[str], heavy: Heavy, more: dict[str, DataFrame], o: Options) -> DataFrame:
    """No atom between light variables: those are split once more at the lower threshold. Around what is still light, atoms
    are stars, sent by their centres; all other facts are few and go everywhere."""
    light = tuple(v for v in q.vars if v not in chosen)
    split = tuple(v for v in light if v in more)
    flags = {a.name: inst[a.name] for a in q.atoms}
    parts = []
    for n in range(len(split) + 1):
        for also in combinations(split, n):
            left = [v for v in light if v not in also]
            own = {}
            for a in q.atoms:
                df = flags[a.name]
                for v in a.vars:
                    if v in split:
                        df = df.join(F.broadcast(more[v].select(F.col("value").alias(v))), v, "left_semi" if v in also else "left_anti")
                own[a.name] = df
            near = restrict(q, [a.name for a in q.atoms if a.set & set(left)])
            far = [a for a in q.atoms if not a.set & set(left)]
            if not left:  # few facts in all: one server
                here = [(own[a.name].withColumn(SERVER, F.lit(0)), a.vars) for a in q.atoms]
                for a, (df, _) in zip(q.atoms, here):
                    o.at(2, a.name, df)
                parts.append(local_join(here, [SERVER], o.p).select(*q.head))
                continue
            out = hypercube_join(near, own, o.p, dict.fromkeys(left, 1), seed=o.seed, meter=o.meter, round=2)
            seen = set(near.vars)
            for a in sorted(far, key=lambda a: -len(a.set & seen)):
                on = [v for v in a.vars if v in seen]
                few = _small(own[a.name], heavy.facts(a, chosen))
                o.at(2, a.name, everywhere(own[a.name], o.p))
                out = out.join(few, on) if on else out.crossJoin(few)
                seen |= a.set
            parts.append(out.select(*q.head))
    return _united(q, inst, parts)


def opened_variables(q: JoinQuery, f: dict[str, Fraction], chosen: frozenset[str]) -> list[str]:
    """One heavy variable of each odd cycle of halves that has some: the one that opens the cycle."""
    cycles = ({v for n in cycle for v in q.atom(n).vars} for cycle in covers.odd_cycles(q, f))
    return [next(v for v in sorted(chosen) if v in around) for around in cycles if around & chosen]


def group_shares(q: JoinQuery, chosen: frozenset[str], f: dict[str, Fraction], p: int, c: float = 1.0) -> tuple[dict[str, int], dict[str, float]]:
    """The dimensions inside a group: of the variables that light atoms hold, whole numbers, and of each that stands alone what
    it would get if its list had as many facts as the largest relation."""
    weight = covers.variable_weights(q, f)
    rho = sum(weight.values(), Fraction(0))
    light = [v for v in q.vars if v not in chosen]
    lone = isolated_vars(residual(q, chosen)) & set(light)
    rest = [v for v in light if v not in lone]
    dims: dict[str, int] = {}
    if rest:
        size = max(1, floor(c * p ** float(sum(weight[x] for x in rest) / rho) + 1e-9))
        own = JoinQuery("rest", tuple(Atom(a.name, a.vars) for a in q.atoms if a.set <= set(rest)), tuple(rest))
        dims = covers.round_shares(own, covers.cover_shares(own, {x: weight[x] for x in rest}, size), size)
    mate = covers.partners(q, covers.open_cycles(q, f, opened_variables(q, f, chosen)), chosen)
    return dims, {x: p ** float((weight[x] + weight[mate[x]] if x in mate else weight[x]) / rho) for x in sorted(lone)}


def run_groups(q: JoinQuery, inst: Instance, chosen: frozenset[str], heavy: Heavy, m: int, f: dict[str, Fraction], o: Options, round: int = 3) -> DataFrame:
    """A group of servers for each tuple of heavy values, in it a grid with a dimension for each light variable.

    A variable that light atoms hold gets p to the power of its weight over the cover number. One that stands alone, its
    atoms' other ends being heavy, gets as much as both it and its partner would, times the part of all facts that its list
    in that group is; over all groups that adds up to the same.
    """
    tuples = heavy_tuples(q, inst, chosen, heavy, o.threshold is not None)
    bound, parts = _residual_parts(q, inst, chosen, tuples)
    rest, lone = group_shares(q, chosen, f, o.p, o.c)
    dims: dict[str, F.Column | int] = dict(rest)
    for x, most in lone.items():
        count = bound[x].groupBy("gid").agg(F.count(F.lit(1)).alias(f"_n_{x}"))
        tuples = tuples.join(count, "gid")  # a group without values for x has no result
        dims[x] = F.greatest(F.lit(1), F.ceil(F.lit(most) * F.col(f"_n_{x}") / m))
    groups = allocate(tuples, dims)
    return _in_groups(q, inst, chosen, groups, bound, parts, [*rest, *lone], o, round)


def run_opened(q: JoinQuery, inst: Instance, chosen: frozenset[str], heavy: Heavy, m: int, f: dict[str, Fraction], o: Options) -> DataFrame:
    """An odd cycle has a heavy variable. First the facts next to one such variable of each cycle are reduced to what its
    heavy values leave; this opens the cycle into a path with weights 1 and 0, by which then partners are chosen."""
    reduced = dict(inst)
    for x in opened_variables(q, f, chosen):
        for a in q.on(x):
            (y,) = a.set - {x}
            near = inst[a.name].select(y).distinct()
            for b in q.on(y):
                if x not in b.vars:
                    reduced[b.name] = skew_semijoin(reduced[b.name], near, [y], heavy.values[y] if heavy.counts.get(y) else None, p=o.p, meter=o.meter, round=1, label=f"{b.name} by {a.name}")
    return run_groups(q, reduced, chosen, heavy, m, f, o, round=5)


def choose_case(q: JoinQuery, f: dict[str, Fraction], chosen: frozenset[str], forced: str | None = None) -> str:
    """The plan for a combination: the fewest rounds that its shape allows."""
    light = set(q.vars) - chosen
    if free := covers.slack_vars(q, f):
        return "slack heavy" if chosen & free else "slack light"
    inner = [a for a in q.atoms if a.set <= light]
    if not chosen:
        return "light"
    if not light or not inner:
        return "stars"
    cycle_heavy = bool(opened_variables(q, f, chosen))
    if forced == "opened" and cycle_heavy:
        return "opened"
    lone = isolated_vars(residual(q, chosen)) & light
    if not lone:
        return "grouped"
    return "opened" if cycle_heavy else "partnered"


def run_case(case: str, q: JoinQuery, inst: Instance, chosen: frozenset[str], heavy: Heavy, more: dict[str, DataFrame], m: int, f: dict[str, Fraction], o: Options) -> DataFrame:
    """The results whose heavy values stand exactly at the chosen variables; inst has the facts of that combination."""
    if not chosen:
        return run_light(q, inst, o, covers.variable_weights(q, f))
    if case == "stars":
        return run_stars(q, inst, chosen, heavy, more, o)
    if case == "opened":
        return run_opened(q, inst, chosen, heavy, m, f, o)
    return run_groups(q, inst, chosen, heavy, m, f, o, {"slack light": 5, "slack heavy": 7}.get(case, 3))


def thresholds(q: JoinQuery, f: dict[str, Fraction], m: int, p: int, least: float | None = None) -> dict[str, float]:
    """How many facts of one relation a value must be in to be heavy: m over p to the power of the variable's weight over
    the cover number, so over the number of variables where the packing is tight."""
    weight = covers.variable_weights(q, f)
    rho = sum(weight.values(), Fraction(0))
    return {x: least if least is not None else m / p ** float(w / rho) for x, w in weight.items()}


def solve_simple(q: JoinQuery, inst: Instance, o: Options) -> DataFrame:
    """All combinations of a simple query."""
    if len(q.atoms) == 1:
        return run_trivial(q, inst)
    inst = {a.name: held(inst[a.name]) for a in q.atoms}
    f, known = covers.half_integral_packing(q, o.prefer), sizes(q, inst)
    m = max(1, *known.values())
    first = thresholds(q, f, m, o.p, o.threshold)
    heavy = find_heavy(q, inst, first, known=known)
    if o.meter is not None:
        for a in q.atoms:
            for v in a.vars:
                o.at(0, f"degrees of {v} in {a.name}", column_degrees(inst[a.name], v).withColumn(SERVER, coordinate("value", o.p, o.seed)))
        for x, n in heavy.counts.items():
            if n:
                o.at(0, f"heavy values of {x}", everywhere(heavy.values[x], o.p))
    cases = {chosen: choose_case(q, f, chosen, o.forced) for chosen in heavy.configurations(q)}
    second = m / o.p ** (2 / len(q.vars))
    more = heavier(q, inst, heavy.values, second) if o.threshold is None and "stars" in cases.values() else {}
    return _united(q, inst, [run_case(case, q, heavy.instance(q, chosen), chosen, heavy, more, m, f, o) for chosen, case in cases.items()])


def solve_configuration(q: JoinQuery, inst: Instance, chosen: frozenset[str], case: str, o: Options) -> DataFrame:
    """One combination alone, which must take the named case; where a relation has no facts in it, it has no results."""
    f, known = covers.half_integral_packing(q, o.prefer), sizes(q, inst)
    m = max(1, *known.values())
    heavy = find_heavy(q, inst, thresholds(q, f, m, o.p, o.threshold), known=known)
    if (got := choose_case(q, f, chosen, o.forced)) != case:
        raise ValueError(f"this combination is a case of {got}, not of {case}")
    if chosen not in heavy.configurations(q):
        return _empty(q, inst)
    return run_case(case, q, heavy.instance(q, chosen), chosen, heavy, {}, m, f, o)


def solve_connected(q: JoinQuery, inst: Instance, o: Options) -> DataFrame:
    """A connected query over at most two variables an atom: contained atoms become filters, then tight or slack."""
    if len(q.vars) == 1:
        return run_trivial(q, inst)
    m = max(sizes(q, inst).values()) if len(q.atoms) > len(absorb(q)[0].atoms) else None
    kept, own = reduce_all(q, inst, o.p, m, o.meter)
    kept = JoinQuery(q.name, kept.atoms, q.head)
    if len(kept.atoms) == 1:
        return run_trivial(kept, own)
    if not is_simple(kept):
        raise ValueError("atoms of more than two variables: use hypercube_join, or guarded_join where one has all variables")
    return solve_simple(kept, own, o)


def part_shares(parts: list[JoinQuery], p: int) -> list[int]:
    """The dimension that each component's results get where they are multiplied: p to the share of its cover number."""
    total = sum((covers.rho_star(c) for c in parts), Fraction(0))
    return [max(1, floor(p ** float(covers.rho_star(c) / total) + 1e-9)) for c in parts]


def component_product(parts: list[tuple[JoinQuery, DataFrame]], p: int, seed: int = 0, meter: Meter | None = None) -> DataFrame:
    """Independent results multiplied on a grid with a dimension for each, p to the share of its cover number."""
    dims = {f"_part_{i}": n for i, n in enumerate(part_shares([c for c, _ in parts], p))}
    routed = []
    for i, (c, df) in enumerate(parts):
        sent = route(df.withColumn(f"_part_{i}", F.xxhash64(*c.head)), [f"_part_{i}"], dims, seed=seed).drop(f"_part_{i}")
        if meter is not None:
            meter.add(9, c.name, sent)
        routed.append((sent, c.head))
    return local_join(routed, [SERVER], p).drop(SERVER)


def worst_case_join(q: JoinQuery, inst: Instance, p: int, **options) -> DataFrame:
    """The whole method for atoms of at most two variables: components, filters, packing, combinations."""
    q.check_plain()
    if any(len(a.vars) > 2 for a in q.atoms):
        raise ValueError("atoms of more than two variables: use hypercube_join, or guarded_join where one has all variables")
    o = Options(p, **options)
    parts = components(q)
    if len(parts) == 1:
        return solve_connected(q, inst, o).select(*q.head)
    return component_product([(c, solve_connected(c, inst, o)) for c in parts], p, o.seed, o.meter).select(*q.head)


ROUNDS = {"trivial": 1, "light": 1, "stars": 2, "grouped": 3, "partnered": 3, "opened": 5, "slack light": 5, "slack heavy": 7}
#: Rounds that come before: contained atoms as filters, and the degrees, where heavy values aren't known to begin with.
FILTER_ROUNDS, STATISTICS_ROUNDS = 2, 1


def _said(dims: dict[str, float]) -> str:
    return " ".join(f"{x}={n:.4g}" for x, n in dims.items())


def _star_grids(q: JoinQuery, chosen: frozenset[str], p: int) -> str:
    """The grid of each further split of the light variables around stars."""
    light = [v for v in q.vars if v not in chosen]
    out = []
    for n in range(len(light) + 1):
        for also in combinations(light, n):
            left = [v for v in light if v not in also]
            near = restrict(q, [a.name for a in q.atoms if a.set & set(left)])
            out.append(f"{','.join(also) or '-'}: {_said(shares_for(near, p, dict.fromkeys(left, 1))) if left else 'one server'}")
    return "; ".join(out)


def explain(q: JoinQuery, p: int, sizes: dict[str, int] | None = None, prefer: str = "zeros") -> list[dict]:
    """What would run: for every component and combination its case, rounds (7 at most, 9 with filters; with the round of
    statistics 10), exponent and predicted load.

    thresholds: in more facts than that a value is heavy. shares: the dimensions of the grid, in each group where values are
    heavy. lists: the dimension of a variable that stands alone if its list had m facts; a shorter list gets its part of that.
    servers: of the grid, or of a group all of whose lists have m facts. splits: grids of stars, by variables heavy at
    the second threshold. opened and partners: the variables that open odd cycles, and whose part a lone one gets. part: the
    component's dimension in the last product. claimed: whether the load is bounded so, not after self-joins and projections.
    """
    m = max((sizes or {}).values(), default=1)
    rows, parts = [], components(q)
    claimed = len({a.table for a in q.atoms}) == len(q.atoms) and set(q.head) == {v for a in q.atoms for v in a.vars}
    plain = {"thresholds": "", "shares": "", "lists": "", "servers": 1, "splits": "", "opened": "", "partners": "", "claimed": claimed}
    for c, part in zip(parts, part_shares(parts, p) if len(parts) > 1 else [1]):
        kept, hosts = absorb(c)
        rho, k = covers.rho_star(kept), len(kept.vars)
        base = plain | {"component": ",".join(a.name for a in c.atoms), "filters": ",".join(sorted(hosts)), "exponent": float(1 / rho), "predicted": m / p ** float(1 / rho), "part": part}
        before = FILTER_ROUNDS if hosts else 0
        if k == 1 or len(kept.atoms) == 1:
            rows.append(base | {"heavy": "", "case": "trivial", "rounds": ROUNDS["trivial"], "all_rounds": ROUNDS["trivial"] + before})
            continue
        if not is_simple(kept):
            rows.append(base | {"heavy": "", "case": "refused", "rounds": 0, "all_rounds": 0, "servers": 0})
            continue
        f = covers.half_integral_packing(kept, prefer)
        limit = thresholds(kept, f, max((sizes or {}).get(a.name, 1) for a in kept.atoms), p)
        base["thresholds"] = " ".join(f"{x}>{n:.6g}" for x, n in limit.items())
        for n in range(k + 1):
            for chosen in map(frozenset, combinations(kept.vars, n)):
                case = choose_case(kept, f, chosen)
                own = base | {"heavy": ",".join(v for v in kept.vars if v in chosen), "case": case, "rounds": ROUNDS[case] + before, "all_rounds": ROUNDS[case] + before + STATISTICS_ROUNDS}
                if not chosen:
                    dims = shares_for(kept, p, covers.variable_weights(kept, f))
                    own |= {"shares": _said(dims), "servers": prod(dims.values())}
                elif case == "stars":
                    own |= {"splits": _star_grids(kept, chosen, p), "servers": p}
                else:
                    dims, lists = group_shares(kept, chosen, f, p)
                    first = opened_variables(kept, f, chosen) if case == "opened" else []
                    mate = covers.partners(kept, covers.open_cycles(kept, f, opened_variables(kept, f, chosen)), chosen)
                    own |= {"shares": _said(dims), "lists": _said(lists), "servers": prod(dims.values()) * prod(max(1, ceil(n - 1e-9)) for n in lists.values()), "opened": ",".join(first), "partners": " ".join(f"{x}:{y}" for x, y in sorted(mate.items()) if x in lists)}
                rows.append(own)
    return rows
