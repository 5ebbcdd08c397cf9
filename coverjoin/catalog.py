"""Every registered query of the join engine with the SQL that it is held against."""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import measures, surface
from .operators import relational
from .plans import baselines, engine, semijoin, stats
from .plans.engine import Options, component_product, explain, find_heavy, worst_case_join
from .plans.grid import Meter
from .plans.hypercube import hypercube_join, shares_for
from .query import Atom, JoinQuery, normalise_atoms, split_self_joins
from .sources import files
from .sources.relations import bind, join_sql, load, relation, relation_sql, set_sizes
from .streaming import streams
from .workloads import SHAPES, workload

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def _add(name: str, run: Query, sql: str | None = None) -> None:
    def go(spark: SparkSession, sf_dir: str) -> DataFrame:
        engine.release()  # what the plans of the queries before kept
        return run(spark, sf_dir)

    QUERIES[name] = go
    if sql:
        ORACLES[name] = sql


def _on(name: str, run: Callable[..., DataFrame], **options) -> Query:
    q, p = workload(name)
    return lambda spark, sf_dir: run(q, load(spark, sf_dir, q), options.get("p", p), **{k: v for k, v in options.items() if k != "p"})


def _sql(name: str) -> str:
    return join_sql(workload(name)[0])


BINARY = [n for n in SHAPES if all(len(a.vars) <= 2 for a in workload(n)[0].atoms)]
for _n in BINARY:
    _add(f"wcj_{_n}", _on(_n, worst_case_join), _sql(_n))
for _n in ("triangle", "triangle_heavy", "triangle_large", "even_cycle", "five_cycle", "star3", "semijoin", "ternary_pair", "dense_triangle", "matching_triangle", "hub_triangle"):
    _add(f"hc_opt_{_n}", _on(_n, hypercube_join, cover="optimal"), _sql(_n))
for _n in ("triangle", "even_cycle", "five_cycle", "path_triangle"):
    _add(f"hc_half_{_n}", _on(_n, hypercube_join, cover="half"), _sql(_n))
    _add(f"bin_{_n}", _on(_n, lambda q, inst, p: baselines.binary_plan(q, inst, baselines.least_order(q, baselines.fan_outs(q, inst)))), _sql(_n))
_add("hc_custom_star3", _on("star3", hypercube_join, cover={"o": 1}), _sql("star3"))
_add("hc_shares_triangle", _on("triangle", hypercube_join, shares={"c": 8, "n": 1, "s": 8}), _sql("triangle"))
for _n in ("triangle", "five_cycle", "even_cycle"):
    _add(f"multiway_{_n}", _on(_n, hypercube_join, cover="half", local="multiway"), _sql(_n))
_add("seq_multiway", _on("triangle", lambda q, inst, p: baselines.single_server_multiway(q, inst)), _sql("triangle"))
_add("gather_all", _on("triangle", lambda q, inst, p: baselines.gather_all(q, inst)), _sql("triangle"))
_add("chain_split", _on("chain", baselines.chain_join), _sql("chain"))
_add("cycle_split", _on("even_cycle", baselines.cycle_join), _sql("even_cycle"))
_add("residual_components", _on("edge_edge_triangle", lambda q, inst, p: baselines.residual_by_components(q, inst, "c")), _sql("edge_edge_triangle"))
_add("guarded_join", _on("guarded", lambda q, inst, p: semijoin.guarded_join(q, inst, p, max(stats.sizes(q, inst).values()))), _sql("guarded"))

# Cases, each with values forced heavy where the data have none.
_add("case_trivial", lambda spark, sf_dir: engine.run_trivial(q := JoinQuery.of("t", "open_order(o), rich_cust(o)"), load(spark, sf_dir, q)), join_sql(JoinQuery.of("t", "open_order(o), rich_cust(o)")))
_add("case_light", _on("triangle", lambda q, inst, p: engine.run_light(q, inst, Options(p))), _sql("triangle"))
_add("case_stars_gather", _on("hub_triangle", worst_case_join, threshold=1), _sql("hub_triangle"))
_add("case_stars", _on("hub_triangle", worst_case_join, threshold=4), _sql("hub_triangle"))
_add("case_grouped", _on("triangle_heavy", worst_case_join), _sql("triangle_heavy"))
_add("case_grouped_even", _on("even_cycle_heavy", worst_case_join), _sql("even_cycle_heavy"))
_add("case_opened_forced", _on("triangle_heavy", worst_case_join, forced="opened"), _sql("triangle_heavy"))
_add("case_slack_light", _on("star3", worst_case_join, threshold=1e9), _sql("star3"))
_add("case_slack_heavy", _on("star3", worst_case_join), _sql("star3"))
_add("packing_cycles", _on("two_triangles", worst_case_join, prefer="cycles"), _sql("two_triangles"))


def _flagged_sql(q: JoinQuery, threshold: float, chosen: frozenset[str]) -> str:
    """The facts of one combination of heavy variables, and the join over them."""
    with_heavy = []
    for x in q.vars:
        each = " UNION ALL ".join(f"SELECT c{a.vars.index(x)} AS value, count(*) AS d FROM ({relation_sql(a.table)}) GROUP BY 1" for a in q.on(x))
        with_heavy.append(f"heavy_{x} AS MATERIALIZED (SELECT value FROM ({each}) GROUP BY value HAVING max(d) > {threshold})")
    for a in q.atoms:
        where = " AND ".join(f"c{i} {'' if v in chosen else 'NOT '}IN (SELECT value FROM heavy_{v})" for i, v in enumerate(a.vars))
        with_heavy.append(f"of_{a.name} AS MATERIALIZED (SELECT {', '.join(f'c{i} AS {v}' for i, v in enumerate(a.vars))} FROM ({relation_sql(a.table)}) WHERE {where})")
    return f"WITH {', '.join(with_heavy)} SELECT {', '.join(q.head)} FROM {' NATURAL JOIN '.join(f'of_{a.name}' for a in _linked(q))}"


def _linked(q: JoinQuery) -> list[Atom]:
    """Atoms in an order in which each shares a variable with one before it, where it can."""
    left, out, seen = list(q.atoms), [], set()
    while left:
        out.append(max(left, key=lambda a: len(a.set & seen)))
        left.remove(out[-1])
        seen |= out[-1].set
    return out


#: One combination each, over relations whose value 0 is heavy: its name, shape, heavy variables, the case that it must take,
#: and the packing.
COMBINATIONS: dict[str, tuple[str, str, str, str]] = {
    "case_partnered": ("eight_cycle", "a b c f g", "partnered", "zeros"),
    "case_grouped_corners": ("six_cycle_chords", "u x", "grouped", "zeros"),
    "case_opened": ("hub_path_triangle", "b d", "opened", "zeros"),
    "case_opened_cycle": ("five_cycle", "a c", "opened", "zeros"),
    "heavy_of_second": ("hub_path_triangle", "b", "partnered", "zeros"),
    "heavy_of_cycle": ("hub_path_triangle", "d", "grouped", "zeros"),
    "case_packing_zeros": ("hub_two_triangles", "c d f", "partnered", "zeros"),
    "case_packing_cycles": ("hub_two_triangles", "c d f", "opened", "cycles"),
    "case_slack_leaf_heavy": ("hub_path_triangle_leaf", "f d", "slack heavy", "zeros"),
    "case_slack_cycle_heavy": ("hub_path_triangle_leaf", "d", "slack light", "zeros"),
}
#: Above this many facts of a relation a hub value is heavy: at the sizes that the relations have, 0 is and no other.
HUB = 9


def _combination(shape: str, chosen: str, case: str, prefer: str) -> tuple[Query, str]:
    q, p = workload(shape)
    heavy = frozenset(chosen.split())
    forced = "opened" if case == "opened" else None
    return (lambda spark, sf_dir: engine.solve_configuration(q, load(spark, sf_dir, q), heavy, case, Options(p, threshold=HUB, prefer=prefer, forced=forced))), _flagged_sql(q, HUB, heavy)


for _n, _c in COMBINATIONS.items():
    _add(_n, *_combination(*_c))


def _product(q: JoinQuery, inst: dict, p: int) -> DataFrame:
    from .structure import components

    return component_product([(c, engine.run_trivial(c, inst)) for c in components(q)], p).select(*q.head)


_add("component_product", _on("apart", _product), _sql("apart"))
_add("absorb_reduce", _on("two_edges_unary", lambda q, inst, p: semijoin.reduce_all(q, inst, p, max(stats.sizes(q, inst).values()))[1]["cust_nation"]), f"SELECT c0 AS c, c1 AS n FROM ({relation_sql('cust_nation')}) WHERE c0 IN (SELECT c0 FROM ({relation_sql('rich_cust')}))")
_add("absorb_solve_two_edges", _on("two_edges_unary", worst_case_join, p=27), _sql("two_edges_unary"))
_add("semijoin_two_way", _on("semijoin", lambda q, inst, p: semijoin.two_way_semijoin(inst["open_order"], inst["order_part"], inst["small_part"], "o", "p", p)), _sql("semijoin"))


def _skew_semijoin(q: JoinQuery, inst: dict, p: int) -> DataFrame:
    heavy = stats.heavy_values(JoinQuery.of("h", [("order_part", ("o", "p"))]), inst, "p", 30)
    return semijoin.skew_semijoin(inst["order_part"], inst["small_part"], ["p"], heavy)


_add("semijoin_skew", _on("semijoin", _skew_semijoin), f"SELECT c0 AS o, c1 AS p FROM ({relation_sql('order_part')}) WHERE c1 IN (SELECT c0 FROM ({relation_sql('small_part')}))")

# Statistics. The threshold of the registered queries is stated, so that the oracle can state it too.
_FLAGS = relation_sql("order_flag")
_add("degree_column", _on("triangle_heavy", lambda q, inst, p: stats.column_degrees(inst["order_flag"], "f")), f"SELECT c1 AS value, count(*) AS degree FROM ({_FLAGS}) GROUP BY c1")
_PART_BOTH = f"SELECT c1 AS value, count(*) AS d FROM ({relation_sql('order_part')}) GROUP BY c1 UNION ALL SELECT c0, count(*) FROM ({relation_sql('part_flag')}) GROUP BY c0"
_add("degree_variable", _on("triangle_heavy", lambda q, inst, p: stats.var_degrees(q, inst, "p")), f"SELECT value, max(d) AS degree FROM ({_PART_BOTH}) GROUP BY value")
_add("degree_tuple", _on("guarded", lambda q, inst, p: stats.tuple_degrees(inst["line_triple"], ["o", "p"])), f"SELECT c0 AS o, c1 AS p, count(*) AS degree FROM ({relation_sql('line_triple')}) GROUP BY c0, c1")
_add("heavy_values", _on("triangle_heavy", lambda q, inst, p: stats.heavy_values(q, inst, "p", 40)), f"SELECT value, max(d) AS degree FROM ({_PART_BOTH}) GROUP BY value HAVING max(d) > 40")
_add("heavy_values_sketch", _on("triangle_heavy", lambda q, inst, p: stats.heavy_candidates(inst["order_part"], "p", 40)), f"SELECT c1 AS value, count(*) AS degree FROM ({relation_sql('order_part')}) GROUP BY c1 HAVING count(*) > 40")
_add("relation_sizes", _on("path_triangle", lambda q, inst, p: stats.relation_sizes(q, inst)), " UNION ALL ".join(f"SELECT '{a.name}' AS relation, count(*) AS tuples FROM ({relation_sql(a.table)})" for a in workload("path_triangle")[0].atoms))



def _skew_free_sql() -> str:
    q, p = workload("triangle")
    shares = shares_for(q, p)
    most = " UNION ALL ".join(f"SELECT count(*) AS n FROM ({relation_sql(a.table)})" for a in q.atoms)
    rows = []
    for a in q.atoms:
        for columns in [[v] for v in a.vars] + [list(a.vars)]:
            by, cut = ", ".join(f"c{a.vars.index(v)}" for v in columns), math.prod(shares[v] for v in columns)
            rows.append(f"SELECT '{a.name}' AS relation, '{','.join(columns)}' AS columns, (SELECT max(d) FROM (SELECT count(*) AS d FROM ({relation_sql(a.table)}) GROUP BY {by})) AS degree, (SELECT max(n) FROM ({most})) / CAST({cut} AS DOUBLE) AS allowed")
    return f"SELECT *, degree <= allowed AS holds FROM ({' UNION ALL '.join(rows)})"


_add("skew_free_report", _on("triangle", lambda q, inst, p: stats.skew_free_report(q, inst, shares_for(q, p))), _skew_free_sql())
_add("light_heavy_split", _on("triangle_heavy", lambda q, inst, p: reduce(DataFrame.unionByName, [df.withColumn("part", F.lit(n)) for n, df in zip(("light", "heavy"), stats.split_by_heavy(inst["order_part"], "p", stats.heavy_values(q, inst, "p", 40)))]).groupBy("part").agg(F.count(F.lit(1)).alias("tuples"))), f"WITH h AS (SELECT value FROM ({_PART_BOTH}) GROUP BY value HAVING max(d) > 40) SELECT CASE WHEN c1 IN (SELECT value FROM h) THEN 'heavy' ELSE 'light' END AS part, count(*) AS tuples FROM ({relation_sql('order_part')}) GROUP BY 1")


def _configured(q: JoinQuery, inst: dict, p: int, chosen: frozenset[str]) -> DataFrame:
    heavy = find_heavy(q, inst, 5)
    own = heavy.instance(q, chosen)
    return reduce(DataFrame.unionByName, [own[a.name].select(F.lit(a.name).alias("relation"), F.col(a.vars[0]).alias("c0"), F.col(a.vars[1]).alias("c1")) for a in q.atoms])


def _configured_sql(chosen: str) -> str:
    q, _ = workload("hub_triangle")
    text = _flagged_sql(q, 5, frozenset(chosen))
    parts = " UNION ALL ".join(f"SELECT '{a.name}' AS relation, {a.vars[0]} AS c0, {a.vars[1]} AS c1 FROM of_{a.name}" for a in q.atoms)
    return f"{text[: text.rindex(' SELECT ' + ', '.join(q.head))]} {parts}"


_add("config_instance", _on("hub_triangle", _configured, chosen=frozenset("x")), _configured_sql("x"))
_add("light_instance", _on("hub_triangle", _configured, chosen=frozenset()), _configured_sql(""))


def _config_union(q: JoinQuery, inst: dict, p: int) -> DataFrame:
    heavy = find_heavy(q, inst, 5)
    return reduce(DataFrame.unionByName, [baselines.binary_plan(q, heavy.instance(q, c)) for c in heavy.configurations(q)])


_add("config_union", _on("hub_triangle", _config_union), _sql("hub_triangle"))


def _fixed(q: JoinQuery, inst: dict, p: int) -> DataFrame:
    heavy = find_heavy(q, inst, 5)
    own = heavy.instance(q, frozenset("x"))
    tuples = engine.heavy_tuples(q, own, frozenset("x"), heavy, True)
    return own["hub1"].join(F.broadcast(tuples), "x").select("x", "y")


_add("fix_tuple_instance", _on("hub_triangle", _fixed), f"SELECT c0 AS x, c1 AS y FROM ({_configured_sql('x')}) WHERE relation = 'hub1'")


def _groups(q: JoinQuery, inst: dict, p: int, weighted: bool) -> DataFrame:
    """Groups of servers for the heavy values of x: equal, or by the part of the facts of hub1 that each is in."""
    heavy = find_heavy(q, inst, 5)
    own = heavy.instance(q, frozenset("x"))
    tuples = engine.heavy_tuples(q, own, frozenset("x"), heavy, True)
    if weighted:
        tuples = tuples.join(stats.column_degrees(inst["hub1"], "x").withColumnRenamed("value", "x"), "x")
    n = F.greatest(F.lit(1), F.ceil(F.lit(p) * F.col("degree") / inst["hub1"].count())) if weighted else 3
    return engine.allocate(tuples, {"y": n}).select("gid", "x", "size", F.col("base").cast("long").alias("base"))


def _groups_sql(weighted: bool) -> str:
    hub = relation_sql("hub1")
    size = f"greatest(1, CAST(ceil({workload('hub_triangle')[1]} * d / (SELECT count(*) FROM ({hub}))) AS INT))" if weighted else "3"
    text = _flagged_sql(workload("hub_triangle")[0], 5, frozenset("x"))
    text = text[: text.rindex(" SELECT x, y, z")]
    return f"{text}, g AS (SELECT value AS x, {size} AS size FROM heavy_x JOIN (SELECT c0, count(*) AS d FROM ({hub}) GROUP BY c0) ON c0 = value) SELECT CAST(row_number() OVER (ORDER BY x) - 1 AS INT) AS gid, x, CAST(size AS INT) AS size, CAST(coalesce(sum(size) OVER (ORDER BY x ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS base FROM g"


_add("group_alloc_equal", _on("hub_triangle", _groups, weighted=False), _groups_sql(False))
_add("group_alloc_weighted", _on("hub_triangle", _groups, weighted=True), _groups_sql(True))


def _metered(run: Callable, what: Callable[[Meter], DataFrame]) -> Callable:
    def go(q: JoinQuery, inst: dict, p: int) -> DataFrame:
        meter = Meter()
        run(q, inst, p, meter)
        return what(meter)

    return go


_grid = lambda q, inst, p, meter: hypercube_join(q, inst, p, "half", meter=meter)
_whole = lambda q, inst, p, meter: worst_case_join(q, inst, p, meter=meter)
_add("hc_routed_counts", _on("triangle", _metered(_grid, Meter.table)))
_add("load_by_round", _on("triangle_heavy", _metered(_whole, Meter.by_round)))
_add("load_run", _on("triangle_heavy", _metered(_whole, lambda m: m.by_round().agg(F.max("load").alias("load")))))
_add("load_one_round", _on("triangle_heavy", _metered(lambda q, inst, p, meter: hypercube_join(q, inst, p, "optimal", meter=meter), Meter.by_round)))
_add("load_semijoin_two_rounds", _on("semijoin", _metered(lambda q, inst, p, meter: semijoin.two_way_semijoin(inst["open_order"], inst["order_part"], inst["small_part"], "o", "p", p, meter=meter), Meter.by_round)))
_add("load_semijoin_one_round", _on("semijoin", _metered(lambda q, inst, p, meter: hypercube_join(q, inst, p, "optimal", meter=meter), Meter.by_round)))


def _replication_sql() -> str:
    """Each tuple goes to as many servers as the shares of the variables that it lacks make."""
    q, p = workload("triangle")
    shares = shares_for(q, p, "half")
    sizes = {a.name: f"(SELECT count(*) FROM ({relation_sql(a.table)}))" for a in q.atoms}
    sent = " + ".join(f"{sizes[a.name]} * {math.prod(n for x, n in shares.items() if x not in a.vars)}" for a in q.atoms)
    return f"SELECT CAST({sent} AS BIGINT) AS sent, CAST({sent} AS DOUBLE) / ({' + '.join(sizes.values())}) AS copies"


_add("replication", _on("triangle", lambda q, inst, p: _metered(_grid, lambda m: measures.replication(m, sum(stats.sizes(q, inst).values())))(q, inst, p)), _replication_sql())
_add("servers_used", _on("triangle_heavy", _metered(_whole, measures.servers_used)))



def _heavy_counts_sql() -> str:
    q, p = workload("triangle_heavy")
    most = " UNION ALL ".join(f"SELECT count(*) AS n FROM ({relation_sql(a.table)})" for a in q.atoms)
    rows = []
    for x in q.vars:
        each = " UNION ALL ".join(f"SELECT c{a.vars.index(x)} AS value, count(*) AS d FROM ({relation_sql(a.table)}) GROUP BY 1" for a in q.on(x))
        rows.append(f"SELECT '{x}' AS variable, (SELECT count(*) FROM (SELECT value FROM ({each}) GROUP BY value HAVING max(d) > (SELECT max(n) FROM ({most})) / 6.0)) AS heavy, CAST({len(q.on(x)) * 6} AS BIGINT) AS cap")
    return " UNION ALL ".join(rows)


_add("heavy_counts", _on("triangle_heavy", lambda q, inst, p: measures.heavy_counts(q, inst, p, 1 / 3, max(stats.sizes(q, inst).values())).withColumn("cap", F.round("cap").cast("long"))), _heavy_counts_sql())


def _load_vs_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For some workloads: cases that ran, measured load and rounds with those of statistics and filters, the load that the
    exponent predicts, its lower bound, how far apart they are in units of log p, and whether the model's conditions hold."""
    parts = []
    for name in ("triangle", "triangle_heavy", "even_cycle_heavy", "star3", "triangle_two_leaves", "event_triangle"):
        q, p = workload(name)
        inst, meter = load(spark, sf_dir, q), Meter()
        n = stats.sizes(q, inst)
        m = max(1, *n.values())
        worst_case_join(q, inst, p, meter=meter)
        predicted = measures.predicted_load("whole", q, m, p)
        own = meter.by_round().agg(F.max("load").alias("load"), F.max(F.when(F.col("round") > 0, F.col("load"))).alias("join_load"), F.count(F.lit(1)).alias("rounds"), F.sum("sent").alias("sent"))
        facts = {"query": name, "p": p, "m": m, "predicted": predicted, "lower_bound": measures.lower_bound(q, m, p, meter.rounds()), "holds": all(measures.preconditions(q, m, p).values()), "least_sent": measures.replication_or_binary(q, n, p, m)}
        parts.append(own.select(*(F.lit(v).alias(k) for k, v in facts.items()), "load", "join_load", "rounds", (F.col("sent") / sum(n.values())).alias("copies"), (F.col("join_load") / predicted / max(1.0, math.log2(p))).alias("slack")))
    return reduce(DataFrame.unionByName, parts)


_add("load_vs_bound", _load_vs_bound)
_add("intermediates", _on("triangle", lambda q, inst, p: baselines.intermediate_sizes(q, inst, ["cust_nation", "supp_nation", "cust_supp"])), f"SELECT 1 AS step, 'cust_nation' AS atom, count(*) AS tuples FROM ({relation_sql('cust_nation')}) UNION ALL SELECT 2, 'supp_nation', count(*) FROM ({join_sql(JoinQuery.of('j', 'cust_nation(c, n), supp_nation(s, n)'))}) UNION ALL SELECT 3, 'cust_supp', count(*) FROM ({_sql('triangle')})")
_add("output_vs_bound", _on("dense_triangle", lambda q, inst, p: hypercube_join(q, inst, p, "half").agg(F.count(F.lit(1)).alias("rows")).withColumn("bound", F.round(F.lit(measures.output_bound(q, stats.sizes(q, inst)))).cast("long"))), f"SELECT count(*) AS rows, CAST(1728 AS BIGINT) AS bound FROM ({_sql('dense_triangle')})")
_add("extmem_triangle", _on("triangle", lambda q, inst, p: measures.simulate_external(q, inst, 6000, 100)[0]), _sql("triangle"))
_add("extmem_blocks", _on("triangle", lambda q, inst, p: measures.simulate_external(q, inst, 6000, 100)[1]))


def _sized(names: list[str], rows_of: Callable[[JoinQuery, int, dict[str, int]], list[dict]]) -> Query:
    """Rows about each shape, from the sizes that its relations have in the stored tables."""

    def go(spark: SparkSession, sf_dir: str) -> DataFrame:
        shapes = {n: workload(n) for n in names}
        size = set_sizes(spark, sf_dir, dict.fromkeys(a.table for q, _ in shapes.values() for a in q.atoms))
        return spark.createDataFrame([{"query": n, **r} for n, (q, p) in shapes.items() for r in rows_of(q, p, {a.name: size[a.table] for a in q.atoms})])

    return go


_add("plan_table", _sized(BINARY, explain))
_add("cover_numbers", _sized(list(SHAPES), lambda q, p, n: [measures.report(q) | {"facts": max(n.values()), "bound": measures.output_bound(q, n)}]))
for _n in ("triangle_large", "path_triangle", "ternary_pair", "contamination"):
    _add(f"count_{_n}", _on(_n, lambda q, inst, p: relational.count_join(q, inst, p)), f"SELECT count(*) AS n FROM ({_sql(_n)})")


# Rewrites: self-joins, projections, repeated variables.
def _self_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = JoinQuery.of("t", "small_mod(x, y), small_mod(y, z), small_mod(x, z)")
    frames = {a.name: relation(spark, sf_dir, "small_mod") for a in q.atoms}
    return worst_case_join(s := split_self_joins(q), bind(s, frames), 64)


_SELF = join_sql(JoinQuery.of("t", "small_mod(x, y), small_mod(y, z), small_mod(x, z)"))
_add("self_join_triangle", _self_join, _SELF)
_add("projected_cycle", lambda spark, sf_dir: relational.project_head(_self_join(spark, sf_dir), ["x", "z"]), f"SELECT DISTINCT x, z FROM ({_SELF})")


def _repeated(spark: SparkSession, sf_dir: str) -> DataFrame:
    q, equal = normalise_atoms(JoinQuery("r", (Atom("small_mod", ("x", "x")), Atom("cust_nation", ("x", "n"))), ("x", "n")))
    return worst_case_join(q, bind(q, {a.table: relation(spark, sf_dir, a.table) for a in q.atoms}, equal), 16)


_add("norm_repeated_var", _repeated, f"SELECT b.c0 AS x, b.c1 AS n FROM ({relation_sql('small_mod')}) a JOIN ({relation_sql('cust_nation')}) b ON a.c0 = b.c0 WHERE a.c0 = a.c1")
_add("keyed_join", lambda spark, sf_dir: baselines.keyed_join(files.table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), [(files.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey"), ["o_custkey"])]), "SELECT o_custkey, o_orderkey, c_nationkey FROM orders JOIN customer ON o_custkey = c_custkey")
_add("hash_join", _on("triangle", lambda q, inst, p: baselines.hash_join(inst["cust_nation"], inst["supp_nation"], ["n"])), join_sql(JoinQuery.of("j", "cust_nation(c, n), supp_nation(s, n)")))
_add("broadcast_join", _on("triangle", lambda q, inst, p: baselines.broadcast_join(inst["cust_nation"], inst["supp_nation"], ["n"])), join_sql(JoinQuery.of("j", "cust_nation(c, n), supp_nation(s, n)")))
_TEXT = "SELECT * FROM cust_nation AS a(c, n) NATURAL JOIN supp_nation AS b(s, n) NATURAL JOIN cust_supp AS d(c, s)"


def _by_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = JoinQuery.from_sql(_TEXT)
    return worst_case_join(q, load(spark, sf_dir, q), 64)


_add("sql_atoms", _by_sql, "WITH " + ", ".join(f"{n} AS ({relation_sql(n)})" for n in ("cust_nation", "supp_nation", "cust_supp")) + f" {_TEXT}")


def _worst(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The triangle on relations of 400 facts that have the most results, and how many the bound allows."""
    q = JoinQuery.of("w", "r(x, y), s(y, z), t(z, x)")
    inst = surface.worst_case(spark, q, 400)
    bound = round(measures.output_bound(q, stats.sizes(q, inst)))
    return worst_case_join(q, inst, 64).agg(F.count(F.lit(1)).alias("results")).withColumn("bound", F.lit(bound).cast("long"))


_add("worst_case_triangle", _worst, "WITH v AS (SELECT unnest(range(20)) AS v) SELECT count(*) AS results, CAST(round(pow(count(DISTINCT (x.v, y.v)), 1.5)) AS BIGINT) AS bound FROM v x, v y, v z")


def _cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Servers of each fact of a triangle's relation by the table function: the dimension of the third variable is open."""
    surface.register(spark)
    facts = load(spark, sf_dir, workload("triangle")[0])["cust_nation"]
    return spark.sql("SELECT c, n, server FROM {facts}, LATERAL grid_cells(CAST(c % 4 + 4 * (n % 4) AS INT), array(4), array(16))", facts=facts)


_add("udtf_grid_cells", _cells, f"SELECT c0 AS c, c1 AS n, CAST(c0 % 4 + 4 * (c1 % 4) + 16 * k AS INT) AS server FROM ({relation_sql('cust_nation')}), (SELECT unnest(range(4)) AS k)")
_add("heavy_sketch", _on("triangle_heavy", lambda q, inst, p: surface.heavy_sketch(inst["order_flag"], "f", 40)), f"SELECT c1 AS value, count(*) AS degree FROM ({_FLAGS}) GROUP BY c1 HAVING count(*) > 40")
_add("load_histogram", _on("triangle_heavy", _metered(_whole, surface.load_histogram)))
for _n in ("doc_token", "page_link"):
    _add(f"edges_{_n}", lambda spark, sf_dir, n=_n: relation(spark, sf_dir, n).dropna().distinct(), relation_sql(_n))

for _n, (_run, _text) in (relational.SURROUND | files.SURROUND | streams.SURROUND).items():
    _add(_n, _run, _text)
