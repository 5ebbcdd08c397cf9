import re

import duckdb
import pytest

import __spark_entry__ as entry
from coverjoin import catalog

SF = "/root/testdata/sf0.001"
SOME = ["wcj_triangle", "wcj_star3", "case_partnered", "case_packing_cycles", "case_slack_leaf_heavy", "group_alloc_weighted", "heavy_counts", "skew_free_report", "hc_opt_ternary_pair", "multiway_triangle", "config_union", "self_join_triangle", "semijoin_skew", "heavy_values_sketch", "light_heavy_split", "norm_repeated_var", "join_asof", "sql_atoms", "worst_case_triangle", "udtf_grid_cells", "heavy_sketch", "extmem_triangle", "sink_bucketed", "wcj_vector_triangle", "join_range", "stream_delta_join", "fn_array"]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def rows(columns, data):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted(columns), sorted(repr(tuple(str(r[i]) for i in order)) for r in data)


@pytest.mark.parametrize("name", SOME)
def test_query_equals_oracle(spark, duck, name):
    df = entry.queries()[name](spark, SF)
    found = duck.execute(entry.oracle_sql()[name])
    assert rows(df.columns, [tuple(r) for r in df.collect()]) == rows([d[0] for d in found.description], found.fetchall())


def test_entry(spark):
    assert entry.entry(spark).count() == 59


def test_names_and_columns():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert all(re.fullmatch(r"\w+", n) for n in entry.queries())


def test_thresholds_follow_the_size_of_the_relations(spark, monkeypatch):
    from coverjoin import catalog

    q, p = catalog.workload("triangle_heavy")
    m = max(catalog.stats.sizes(q, catalog.load(spark, SF, q)).values())
    got = {r.variable: (r.heavy, r.cap) for r in entry.queries()["heavy_counts"](spark, SF).collect()}
    want = {x: catalog.stats.var_degrees(q, catalog.load(spark, SF, q), x).where(f"degree > {m / p ** (1 / 3)}").count() for x in q.vars}
    assert {x: n for x, (n, _) in got.items()} == want and any(want.values())
    assert all(n <= cap for n, cap in got.values())

    q, p = catalog.workload("two_edges_unary")
    inst, seen = catalog.load(spark, SF, q), []
    real = catalog.semijoin.reduce_all
    monkeypatch.setattr(catalog.semijoin, "reduce_all", lambda q, inst, p, m: seen.append(m) or real(q, inst, p, m))
    entry.queries()["absorb_reduce"](spark, SF)
    assert seen == [max(catalog.stats.sizes(q, inst).values())]


def test_ternary_pair_reads_all_lines_of_its_line_numbers(spark, duck):
    from coverjoin import catalog

    lines = duck.execute("SELECT DISTINCT l_linenumber, l_orderkey % 20, l_partkey % 20, l_suppkey % 20 FROM lineitem WHERE l_linenumber >= 5").fetchall()
    a, b, link = ([r[1:] for r in lines if r[0] == n] for n in (7, 6, 5))
    first, second, third = {(o, p) for o, p, _ in link}, {(p, s) for _, p, s in link}, {(s, o) for o, _, s in link}
    want = sum((u, x) in first and (v, y) in second and (w, z) in third for u, v, w in a for x, y, z in b)
    assert entry.queries()["count_ternary_pair"](spark, SF).first().n == want > 0
    inst = catalog.load(spark, SF, catalog.workload("ternary_pair")[0])
    assert {n: inst[n].count() for n in ("ternary_a", "ternary_b", "link_order", "link_part", "link_supp")} == {"ternary_a": len(a), "ternary_b": len(b), "link_order": len(first), "link_part": len(second), "link_supp": len(third)}


def test_replication_is_copies_of_each_tuple(spark):
    from coverjoin import catalog

    q, _ = catalog.workload("triangle")
    r = entry.queries()["replication"](spark, SF).first()
    assert r.copies == r.sent / sum(catalog.stats.sizes(q, catalog.load(spark, SF, q)).values()) and 1 <= r.copies <= 64


def test_sql_text():
    from coverjoin.query import JoinQuery

    q = JoinQuery.from_sql("select distinct x, z from r as a(x, y) natural join r b(y, z);")
    assert q.head == ("x", "z") and [(a.name, a.vars, a.table) for a in q.atoms] == [("a", ("x", "y"), "r"), ("b", ("y", "z"), "r")]
    for bad in ("SELECT x FROM r AS a(x, y)", "SELECT * FROM r", "SELECT * FROM r a(x, y) JOIN s b(y, z)", "SELECT * FROM r a(x, y + 1)", "DELETE FROM r a(x)"):
        with pytest.raises(ValueError):
            JoinQuery.from_sql(bad)


def test_bucketed_tables_meet_without_an_exchange(spark):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = entry.queries()["sink_bucketed"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert "Exchange" not in plan and "SortMergeJoin" in plan


def test_external_memory_is_checked(spark):
    from coverjoin import catalog
    from coverjoin.functions import measures

    q, _ = catalog.workload("triangle")
    inst = catalog.load(spark, SF, q)
    m = sum(catalog.stats.sizes(q, inst).values())
    fits, not_fits = (measures.simulate_external(q, inst, w, 10)[1].first() for w in (m, m // 5))
    assert fits.fits and fits.most <= m and not_fits.servers > fits.servers and not_fits.fits == (not_fits.most <= m // 5)
    assert fits.blocks >= 2 * -(-fits.most // 10)


def test_external_memory_takes_as_many_jobs_for_any_number_of_servers(spark):
    from coverjoin import catalog
    from coverjoin.functions import measures

    q, _ = catalog.workload("triangle")
    inst, jobs = catalog.load(spark, SF, q), []
    want = sorted(map(tuple, catalog.baselines.binary_plan(q, inst).collect()))
    for w in (2000, 100):
        spark.sparkContext.setJobGroup(f"external {w}", "")
        out, moved = measures.simulate_external(q, inst, w, 10)
        jobs.append((moved.first().servers, len(spark.sparkContext.statusTracker().getJobIdsForGroup(f"external {w}"))))
        assert sorted(map(tuple, out.collect())) == want
    spark.sparkContext._jsc.clearJobGroup()
    assert jobs[1][0] > 10 * jobs[0][0] and jobs[1][1] < jobs[0][1] + 8


def test_external_memory_takes_servers_for_the_sizes_there_are(spark):
    from math import prod

    from coverjoin import catalog
    from coverjoin.functions import measures

    q, _ = catalog.workload("triangle")
    size = {"cust_nation": 15_000, "supp_nation": 1_000, "cust_supp": 598_000}
    shares = measures.external_shares(q, size, 6000)
    assert sum(size[a.name] / prod(shares[v] for v in a.vars) for a in q.atoms) <= 6000
    assert sum(size[a.name] * prod(shares[v] for v in q.vars if v not in a.vars) for a in q.atoms) < 2 * sum(size.values())
    alike = measures.external_shares(q, dict.fromkeys(size, 598_000), 6000)
    assert prod(alike.values()) <= measures.io_cost(q, 598_000, 6000, 1)["servers"]
    inst = catalog.load(spark, SF, q)
    most = sum(catalog.stats.sizes(q, inst).values())
    blocks = measures.simulate_external(q, inst, most // 10, 1)[1].first().blocks
    assert blocks < 3 * most  # equal shares would store two and more copies of each tuple, and read them


def test_plans_and_covers_are_of_the_stored_tables(spark, duck):
    facts = {n: max(duck.execute(f"SELECT count(*) FROM ({catalog.relation_sql(a.table)})").fetchone()[0] for a in catalog.workload(n)[0].atoms) for n in ("triangle", "guarded", "ternary_pair", "doc_chain", "hub_triangle")}
    covers = {r.query: r for r in entry.queries()["cover_numbers"](spark, SF).collect()}
    assert {n: covers[n].facts for n in facts} == facts and set(covers) == set(catalog.SHAPES)
    want = duck.execute(f"SELECT count(*) FROM ({entry.oracle_sql()['wcj_triangle']})").fetchone()[0]
    assert facts["triangle"] <= covers["triangle"].bound and want <= covers["triangle"].bound
    plans = entry.queries()["plan_table"](spark, SF).where("query = 'triangle'").collect()
    assert plans and all(abs(r.predicted - facts["triangle"] / 64**r.exponent) < 1e-6 for r in plans)


def test_load_against_bounds(spark):
    rows = {r.query: r for r in entry.queries()["load_vs_bound"](spark, SF).collect()}
    assert all(r.load >= r.join_load >= 1 and r.rounds >= 2 and r.lower_bound <= r.predicted for r in rows.values())
