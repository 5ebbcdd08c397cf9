import random
import re
from itertools import product

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from coverjoin import covers
from coverjoin.plans import baselines, engine, grid, hypercube
from coverjoin.plans.engine import choose_case, explain, worst_case_join
from coverjoin.plans.grid import Meter
from coverjoin.plans.hypercube import hypercube_join
from coverjoin.query import JoinQuery


def brute(q, facts):
    out = set()
    domain = {v: sorted({t[i] for a in q.atoms for i, x in enumerate(a.vars) if x == v for t in facts[a.name]}) for v in q.vars}

    def go(i, made):
        if i == len(q.vars):
            out.add(tuple(made[v] for v in q.head))
            return
        x = q.vars[i]
        for v in domain[x]:
            now = made | {x: v}
            if all(any(all(t[j] == now[y] for j, y in enumerate(a.vars) if y in now) for t in facts[a.name]) for a in q.atoms if x in a.vars):
                go(i + 1, now)

    go(0, {})
    return {r for r in out if all(tuple(dict(zip(q.head, r))[v] for v in a.vars) in facts[a.name] for a in q.atoms)}


def make(spark, q, seed, n=14, domain=5):
    rng = random.Random(seed)
    facts = {a.name: {tuple(rng.choice([0, 0, *range(domain)]) for _ in a.vars) for _ in range(n)} for a in q.atoms}
    return facts, {a.name: spark.createDataFrame(sorted(facts[a.name]), ", ".join(f"`{v}` long" for v in a.vars)).coalesce(1) for a in q.atoms}


SHAPES = {
    "triangle": "a(x,y), b(y,z), c(z,x)",
    "square": "a(w,x), b(x,y), c(y,z), d(z,w)",
    "pentagon": "a(v,w), b(w,x), c(x,y), d(y,z), e(z,v)",
    "path_triangle": "a(u,v), b(v,w), c(w,x), d(x,y), e(y,w)",
    "star": "a(c,x), b(c,y), d(c,z)",
    "leaf": "a(u,v), b(v,w), c(w,x), d(x,v)",
    "filtered": "a(x,y), b(y,z), f(y), g(x)",
    "apart": "a(x,y), b(z,w), c(w)",
}


@pytest.mark.parametrize(("name", "p", "threshold"), [*((n, 8, None) for n in SHAPES), ("triangle", 27, 3), ("star", 27, 3), ("square", 16, 4), ("path_triangle", 32, 5)])
def test_worst_case_join_is_exact(spark, name, p, threshold):
    q = JoinQuery.of(name, SHAPES[name])
    facts, inst = make(spark, q, len(name))
    want = brute(q, facts)
    assert want
    got = [tuple(r) for r in worst_case_join(q, inst, p, threshold=threshold, seed=p).collect()]
    assert len(got) == len(set(got)) and set(got) == want


def test_hypercube_variants(spark):
    q = JoinQuery.of("t", SHAPES["triangle"])
    facts, inst = make(spark, q, 1)
    want = brute(q, facts)
    for cover, local in product(("optimal", "half", {"x": 1}), ("catalyst", "multiway")):
        assert {tuple(r) for r in hypercube_join(q, inst, 8, cover, local=local).collect()} == want
    assert {tuple(r) for r in baselines.single_server_multiway(q, inst).collect()} == want
    assert {tuple(r) for r in baselines.binary_plan(q, inst).collect()} == want
    assert {tuple(r) for r in baselines.cycle_join(q, inst, 8).collect()} == want


def test_a_server_joins_more_than_it_holds(spark):
    """Facts of one server that aren't all in its memory: by its Python's peak, with the right results."""
    n = 300_000
    frames = {
        "r": spark.range(n).select((F.col("id") % 50_000).alias("x"), F.col("id").alias("y")),
        "s": spark.range(2_000).select((F.col("id") * 150).alias("y"), (F.col("id") % 7).alias("z")),
        "t": spark.range(n).select((F.col("id") % 50_000).alias("x"), F.floor(F.col("id") / 50_000).alias("z")),
    }
    q = JoinQuery.of("large", "r(x, y), s(y, z), t(x, z)")

    def peaks() -> int:
        import resource

        seen = spark.range(0, 64, 1, 64).mapInArrow(lambda batches: (b.append_column("mb", pa.array([resource.getrusage(resource.RUSAGE_SELF).ru_maxrss // 1024] * b.num_rows, pa.int64())) for b in batches), "id long, mb long")
        return seen.agg(F.max("mb")).first()[0]

    want = sorted(map(tuple, frames["r"].join(frames["s"], "y").join(frames["t"], ["x", "z"]).select("x", "y", "z").collect()))
    before = peaks()
    got = sorted(map(tuple, baselines.single_server_multiway(q, frames).select("x", "y", "z").collect()))
    assert got == want and len(got) > 1000
    assert peaks() < before + 150


@pytest.mark.parametrize("kind", ["long", "string"])
def test_runs_of_a_value_are_never_cut(spark, monkeypatch, kind):
    """Few facts held at a time, values with more facts than that, several servers."""
    monkeypatch.setattr(grid, "HELD", 5)
    rng = random.Random(31)
    facts = {a: {(rng.randrange(6) ** 2, rng.randrange(9)) for _ in range(40)} for a in "rst"}
    q = JoinQuery.of("runs", "r(x, y), s(y, z), t(x, z)")
    inst = {a.name: spark.createDataFrame(sorted(facts[a.name]), list(a.vars)).select(*(F.col(v).cast(kind).alias(v) for v in a.vars)) for a in q.atoms}
    want = sorted((x, y, z) for x, y in facts["r"] for b, z in facts["s"] if b == y and (x, z) in facts["t"])
    for p in (1, 8):
        got = hypercube_join(q, inst, p, "half", local="multiway").select("x", "y", "z").collect()
        assert sorted(tuple(map(int, r)) for r in got) == want and len(want) > 10


def test_servers_stand_together_where_copies_are_many(spark, monkeypatch):
    """A cycle of two large and two small relations: the grid copies the large ones, slabs only the small ones."""
    q = JoinQuery.of("e", "a(o, c), b(c, n), d(s, n), e(o, s)")
    rng = random.Random(4)
    facts = {"a": {(o, rng.randrange(12)) for o in range(300)}, "b": {(c, c % 3) for c in range(12)}, "d": {(s, s % 3) for s in range(9)}, "e": {(o, rng.randrange(9)) for o in range(300) for _ in range(2)}}
    inst = {a.name: spark.createDataFrame(sorted(facts[a.name]), ", ".join(f"`{v}` long" for v in a.vars)).coalesce(1) for a in q.atoms}
    want, size = brute(q, facts), {n: len(f) for n, f in facts.items()}
    sent = {}
    for most in (10**9, 100):
        monkeypatch.setattr(hypercube, "MOST_COPIES", most)
        meter = Meter()
        assert sorted(tuple(r) for r in hypercube_join(q, inst, 16, "half", meter=meter).collect()) == sorted(want)
        sent[most] = meter.by_round().first()["sent"]
    assert want and sent[10**9] == 4 * sum(size.values()) and sent[100] == size["a"] + size["e"] + 16 * (size["b"] + size["d"])
    skewed = inst | {n: inst[n].withColumn("o", F.lit(7).cast("long")).distinct() for n in "ae"}
    assert hypercube.slabs(q, skewed, 16, dict.fromkeys(q.vars, 2))["o"] != 16  # one slab would have it all


def test_servers_join_in_an_order_that_makes_few_rows_in_between(spark):
    q = JoinQuery.of("cycle", "a(o, c), b(c, n), d(s, n), e(o, s)")
    rows = {"a": [(o, o % 40) for o in range(400)], "b": [(c, c % 2) for c in range(40)], "d": [(s, s % 2) for s in range(30)], "e": [(o, (o * 7) % 30) for o in range(400)]}
    inst = {a.name: spark.createDataFrame(rows[a.name], ", ".join(f"{v} long" for v in a.vars)) for a in q.atoms}
    want = sorted((o, c, n, s) for o, c in rows["a"] for b, n in rows["b"] if b == c for e, s in rows["e"] if e == o and s % 2 == n)
    for run in (hypercube_join(q, inst, 16, "half"), worst_case_join(q, inst, 16)):
        joined = re.findall(r"Join Inner, (.*)", run._jdf.queryExecution().analyzed().toString())
        assert len(joined) >= 3 and not any(set(re.findall(r"(\w+)#\d+L? =", j)) == {"_server", "n"} for j in joined)
        assert sorted(tuple(r[v] for v in ("o", "c", "n", "s")) for r in run.collect()) == want


def test_cases_and_explain(spark):
    q = JoinQuery.of("p", SHAPES["path_triangle"])
    f = covers.half_integral_packing(q)
    seen = {choose_case(q, f, frozenset(c)) for n in range(6) for c in __import__("itertools").combinations(q.vars, n)}
    assert {"light", "stars", "grouped"} <= seen and seen & {"partnered", "opened"}
    rows = explain(q, 64, {"a": 1000})
    assert len(rows) == 32 and all(r["rounds"] <= 5 for r in rows)
    rows = [r for shape in SHAPES.values() for r in explain(JoinQuery.of("s", shape), 64)]
    assert max(r["rounds"] for r in rows) == 9 and max(r["all_rounds"] for r in rows) == 10
    assert max(r["rounds"] for r in rows if not r["filters"]) == 7
    assert {r["case"] for r in rows} >= {"slack light", "slack heavy", "grouped", "stars", "opened"}
    with pytest.raises(ValueError):
        engine.worst_case_join(JoinQuery.of("h", "a(x,y,z), b(z,w)"), {}, 8)


def test_explain_has_the_grids_that_run(spark):
    q = JoinQuery.of("t", SHAPES["triangle"])
    rows = {r["heavy"]: r for r in explain(q, 64, {a.name: 6400 for a in q.atoms})}
    light, x = rows[""], q.vars[0]
    assert light["shares"] == " ".join(f"{v}=4" for v in q.vars) and light["servers"] == 64
    assert light["thresholds"] == " ".join(f"{v}>1600" for v in q.vars)
    one = rows[x]
    assert one["case"] == "grouped" and one["servers"] == 16 and x not in one["shares"] and not one["lists"]
    assert ": " in rows[",".join(q.vars[:2])]["splits"] and "one server" in rows[",".join(q.vars)]["splits"]
    q = JoinQuery.of("p", SHAPES["path_triangle"])
    f, rows = covers.half_integral_packing(q), explain(q, 64)
    for r in rows:
        if r["case"] in ("grouped", "partnered", "opened"):
            dims, lists = engine.group_shares(q, frozenset(r["heavy"].split(",")), f, 64)
            assert set(r["shares"].split()) == {f"{x}={n}" for x, n in dims.items()} and len(r["lists"].split()) == len(lists)
            assert r["servers"] >= 1 and bool(r["opened"]) == (r["case"] == "opened") and (not lists or r["partners"])
    rows = explain(JoinQuery.of("two", "a(x, y), b(z, w)"), 64)
    assert [r["part"] for r in rows] == [8, 8] and all(r["claimed"] for r in rows)


def test_meter_and_no_extra_exchange(spark):
    q = JoinQuery.of("t", SHAPES["triangle"])
    _, inst = make(spark, q, 2, n=40, domain=12)
    meter = Meter()
    df = hypercube_join(q, inst, 8, "half", meter=meter)
    row = meter.by_round().first()
    sizes = [inst[a.name].count() for a in q.atoms]
    assert row["sent"] == 2 * sum(sizes) and row["load"] >= sum(sizes) / 4 / 2
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 3


def only(spark, q, inst, threshold, chosen):
    """Brute force: the results whose heavy values stand exactly at the chosen variables."""
    facts = {a.name: {tuple(r) for r in inst[a.name].collect()} for a in q.atoms}
    degree = {x: {} for x in q.vars}
    for a in q.atoms:
        for i, x in enumerate(a.vars):
            own = {}
            for t in facts[a.name]:
                own[t[i]] = own.get(t[i], 0) + 1
            for v, n in own.items():
                degree[x][v] = max(n, degree[x].get(v, 0))
    return {r for r in brute(q, facts) if all((degree[x][v] > threshold) == (x in chosen) for x, v in zip(q.head, r))}


EIGHT = "r1(x1,x2), r2(x2,x3), r3(x3,x4), r4(x4,x5), r5(x5,x6), r6(x6,x7), r7(x7,x8), r8(x8,x1)"
HUBS = {
    ("grouped", "a(u,v), b(v,w), c(w,x), d(x,y), e(y,z), f(z,u), g(u,w), h(x,z)", "zeros"): ["ux"],
    ("partnered", EIGHT, "zeros"): [("x1", "x2", "x3", "x6", "x7")],
    ("opened", "a(u,v), b(v,w), c(w,x), d(x,y), e(y,w)", "zeros"): ["vx", "vy", "vw"],
    ("partnered", "a(u,v), b(v,w), c(w,x), d(x,y), e(y,w)", "zeros"): ["v"],
    ("grouped", "a(u,v), b(v,w), c(w,x), d(x,y), e(y,w)", "zeros"): ["x"],
    ("slack heavy", "a(c,x), b(c,y), d(c,z)", "zeros"): ["z", "yz", "cz", "xyz"],
    ("slack light", "a(c,x), b(c,y), d(c,z)", "zeros"): ["", "c", "x", "cx"],
    ("partnered", "a(x,y), b(y,z), c(z,x), d(z,u), e(u,v), f(v,w), g(w,u)", "zeros"): ["yz"],
    ("opened", "a(x,y), b(y,z), c(z,x), d(z,u), e(u,v), f(v,w), g(w,u)", "cycles"): ["yz"],
}


@pytest.mark.parametrize(("case", "shape", "prefer", "chosen"), [(*k, frozenset(c)) for k, cs in HUBS.items() for c in cs])
def test_each_case_by_itself(spark, case, shape, prefer, chosen):
    """Hub values are heavy: the results of one combination, by the case that it names, are those of brute force."""
    q = JoinQuery.of("h", shape)
    threshold = 3
    inst = {}
    for a in q.atoms:  # value 0 is heavy, 1 to 4 are light
        pairs = [(0, 0), *((0, v) for v in range(1, 5)), *((v, 0) for v in range(1, 5)), (1, 2), (2, 1), (3, 3), (1, 1), (4, 2), (2, 4)]
        inst[a.name] = spark.createDataFrame(pairs, ", ".join(f"`{v}` long" for v in a.vars)).coalesce(1)
    meter = Meter()
    f = covers.half_integral_packing(q, prefer)
    if case.startswith("slack") and (chosen & covers.slack_vars(q, f) != set()) != (case == "slack heavy"):
        pytest.skip("another variable is slack")
    got = [tuple(r) for r in engine.solve_configuration(q, inst, chosen, case, engine.Options(16, threshold=threshold, prefer=prefer, meter=meter)).collect()]
    want = only(spark, q, inst, threshold, chosen)
    assert want and len(got) == len(set(got)) and set(got) == want
    assert meter.by_round().count()


@pytest.mark.parametrize(("chosen", "case"), [("x", "grouped"), ("xyz", "stars"), ("", "light")])
def test_a_combination_without_facts_has_no_results(spark, chosen, case):
    """All values heavy, as in small domains of large tables: combinations with a light variable are empty, with the types of the join."""
    q = JoinQuery.of("t", "a(x,y), b(y,z), c(z,x)")
    pairs = [(u, v) for u in range(3) for v in range(3)]
    inst = {a.name: spark.createDataFrame(pairs, ", ".join(f"`{v}` long" for v in a.vars)).coalesce(1) for a in q.atoms}
    df = engine.solve_configuration(q, inst, frozenset(chosen), case, engine.Options(8, threshold=2))
    assert df.dtypes == [(v, "bigint") for v in q.head] and df.count() == (27 if len(chosen) == 3 else 0)


def test_the_meter_counts_what_the_exchanges_carry(spark):
    """Tuples that the meter counts for the routed relations are the rows that the plan's own exchanges wrote."""
    q = JoinQuery.of("s", SHAPES["star"])
    _, inst = make(spark, q, 3, n=60, domain=30)
    meter = Meter()
    o = engine.Options(27, meter=meter)
    f = covers.half_integral_packing(q)
    chosen, known = frozenset(), {a.name: inst[a.name].count() for a in q.atoms}
    heavy = engine.find_heavy(q, inst, 1e9, known=known)
    df = engine.run_case("slack light", q, heavy.instance(q, chosen), chosen, heavy, {}, 60, f, o)
    plan = df._jdf.queryExecution().executedPlan()
    df._jdf.queryExecution().toRdd().count()
    sent = {r["relation"]: r["n"] for r in meter.table().groupBy("relation").agg({"tuples": "sum"}).withColumnRenamed("sum(tuples)", "n").collect()}
    final = plan.executedPlan() if hasattr(plan, "executedPlan") else plan
    rows, todo = [], [final]
    while todo:
        node = todo.pop()
        name = node.nodeName()
        if name == "Exchange":
            rows.append(node.metrics().get("shuffleRecordsWritten").get().value())
        if name.endswith("QueryStage"):
            todo.append(node.plan())
        for i in range(node.children().size()):
            todo.append(node.children().apply(i))
    assert sorted(rows) == sorted(sent.values()) and len(rows) == 3


def test_reduction_at_servers(spark):
    from coverjoin.plans.semijoin import skew_semijoin, two_way_semijoin

    rng = random.Random(2)
    s = {(rng.choice([0, 0, 0, *range(9)]), rng.randrange(30)) for _ in range(80)}
    guard = spark.createDataFrame(sorted(s), "x long, y long")
    filt = spark.createDataFrame([(0,), (2,), (5,)], "x long")
    heavy = guard.groupBy("x").count().where("count > 12").selectExpr("x as value")
    want = sorted(t for t in s if t[0] in (0, 2, 5))
    meter = Meter()
    assert sorted(map(tuple, skew_semijoin(guard, filt, ["x"], heavy, 4, meter).collect())) == want
    labels = {r["relation"] for r in meter.table().collect()}
    assert labels == {"guard", "guard, filter", "guard, heavy filter"}
    right = spark.createDataFrame([(y,) for y in range(0, 30, 3)], "y long")
    meter = Meter()
    got = sorted(map(tuple, two_way_semijoin(filt, guard, right, "x", "y", 8, meter=meter).collect()))
    assert got == [t for t in want if t[1] % 3 == 0] and meter.rounds() == 2


def test_six_facts(spark):
    """Two relations on one variable: which facts each combination has, and what fixing a value keeps."""
    q = JoinQuery.of("j", "r(x, y), s(y, z)")
    inst = {"r": spark.createDataFrame([("a", "d"), ("b", "d"), ("c", "e")], "x string, y string"), "s": spark.createDataFrame([("d", "a"), ("e", "b"), ("c", "d")], "y string, z string")}
    heavy = engine.find_heavy(q, inst, 3 / 4**0.5)
    assert {x: sorted(r.value for r in df.collect()) for x, df in heavy.values.items()} == {"x": [], "y": ["d"], "z": []}
    sets = {c: {n: sorted(map(tuple, df.collect())) for n, df in heavy.instance(q, c).items()} for c in (frozenset(), frozenset("y"))}
    assert sets[frozenset("y")] == {"r": [("a", "d"), ("b", "d")], "s": [("d", "a")]}
    assert sets[frozenset()] == {"r": [("c", "e")], "s": [("c", "d"), ("e", "b")]}
    assert heavy.configurations(q) == [frozenset(), frozenset("y")]
    assert [tuple(r) for r in inst["r"].where("x = 'c'").collect()] == [("c", "e")] and inst["s"].count() == 3


def test_groups_are_disjoint_and_within_budget(spark):
    q = JoinQuery.of("t", SHAPES["triangle"])
    _, inst = make(spark, q, 5, n=30, domain=6)
    heavy = engine.find_heavy(q, inst, 4)
    chosen = next(c for c in heavy.configurations(q) if len(c) == 1)
    tuples = engine.heavy_tuples(q, heavy.instance(q, chosen), chosen, heavy, True)
    rows = engine.allocate(tuples, {"y": 3, "w": tuples.gid % 2 + 1}).orderBy("gid").collect()
    assert [r["gid"] for r in rows] == list(range(len(rows))) and rows[0]["base"] == 0
    assert all(a["base"] + a["size"] == b["base"] for a, b in zip(rows, rows[1:]))
    assert [r["size"] for r in rows] == [3 * (g % 2 + 1) for g in range(len(rows))]


def test_thresholds_that_are_too_low_are_refused(spark, monkeypatch):
    q = JoinQuery.of("t", SHAPES["triangle"])
    _, inst = make(spark, q, 5, n=30, domain=6)
    monkeypatch.setattr(engine, "MOST_ROWS", 2)
    with pytest.raises(ValueError):
        worst_case_join(q, inst, 8, threshold=0)
    engine.release()


@pytest.mark.parametrize("hubs", [1, 30])
def test_even_cycle_has_no_large_intermediate(spark, hubs):
    """Many rows on either side of few values of n: no step multiplies the two lists, whether or not values of o are heavy."""
    from coverjoin.plans import baselines

    q = JoinQuery.of("e", "oc(o, c), cn(c, n), sn(s, n), os(o, s)")
    facts = {"oc": {(o % (60 // hubs), o) for o in range(60)}, "cn": {(c, c % 2) for c in range(60)}, "sn": {(s, s % 2) for s in range(60)}, "os": {(o % (60 // hubs), (o * 7) % 60) for o in range(60)}}
    inst = {a.name: spark.createDataFrame(sorted(facts[a.name]), ", ".join(f"{v} long" for v in a.vars)).coalesce(1) for a in q.atoms}
    order = baselines.least_order(q, baselines.fan_outs(q, inst))
    if hubs == 1:
        assert max(r.tuples for r in baselines.intermediate_sizes(q, inst, order).collect()) <= 60
    for got in (baselines.binary_plan(q, inst, order), baselines.cycle_join(q, inst, 16)):
        found = [tuple(r) for r in got.collect()]
        assert len(found) == len(set(found)) and set(found) == brute(q, facts)


def test_heavy_values_of_a_chain_have_grids(spark):
    rng = random.Random(6)
    left = {(rng.randrange(40), rng.choice([0, 0, 1, 2, 3])) for _ in range(90)}
    right = {(rng.choice([0, 1, 1, 4]), rng.randrange(50)) for _ in range(90)}
    heavy = spark.createDataFrame([(0,), (1,), (9,)], "value long")
    got = baselines.heavy_join(spark.createDataFrame(sorted(left), "a long, x long"), spark.createDataFrame(sorted(right), "x long, b long"), "x", heavy, 16)
    assert sorted((r.a, r.x, r.b) for r in got.collect()) == sorted((a, x, b) for a, x in left for y, b in right if x == y and x in (0, 1))
    q = JoinQuery.of("c", "a(w,x), b(x,y), c(y,z)")
    facts, inst = make(spark, q, 4, n=40, domain=6)
    assert {tuple(r) for r in baselines.chain_join(q, inst, 16).collect()} == brute(q, facts)
