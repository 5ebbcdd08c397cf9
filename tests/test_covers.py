from fractions import Fraction
from itertools import combinations

import pytest

from coverjoin import covers as C
from coverjoin.query import JoinQuery, normalise_atoms, parse_atoms, split_self_joins
from coverjoin.structure import absorb, components, degree, guard_atom, is_simple, isolated_vars, max_degree, residual

H = Fraction(1, 2)


def graph(edges):
    return JoinQuery.of("g", [(f"e{i}", e) for i, e in enumerate(edges)])


def simple_graphs(most_atoms=7):
    for n in (3, 4, 5):
        pairs = list(combinations("abcde"[:n], 2))
        for m in range(2, min(len(pairs), most_atoms) + 1):
            for edges in combinations(pairs, m):
                q = graph(edges)
                if len(q.vars) == n and len(components(q)) == 1:
                    yield q


SHAPES = {
    "chain3": ("a(w,x), b(x,y), c(y,z)", 2, 2),
    "semijoin": ("r(x), s(x,y), t(y)", 2, 1),
    "triangle": ("a(x,y), b(y,z), c(z,x)", Fraction(3, 2), Fraction(3, 2)),
    "cycle6_chords": ("a(u,v), b(v,w), c(w,x), d(x,y), e(y,z), f(z,u), g(u,w), h(x,z)", 3, 3),
    "path_triangle": ("a(u,v), b(v,w), c(w,x), d(x,y), e(y,w)", Fraction(5, 2), Fraction(5, 2)),
    "path_triangle_leaf": ("a(u,v), b(v,w), c(w,x), d(x,y), e(y,w), f(v,t)", Fraction(5, 2), Fraction(7, 2)),
    "two_triangles": ("a(u,v), b(v,w), c(w,u), d(w,x), e(x,y), f(y,z), g(z,x)", 3, 3),
    "star3": ("a(c,x), b(c,y), d(c,z)", 1, 3),
    "ternary": ("a(u,v,w), b(x,y,z), c(u,x), d(v,y), e(w,z)", 3, 2),
}


@pytest.mark.parametrize("name", SHAPES)
def test_cover_numbers(name):
    text, tau, rho = SHAPES[name]
    q = JoinQuery.of(name, text)
    assert C.tau_star(q) == tau and C.rho_star(q) == rho
    assert sum(C.edge_packing(q).values()) == tau and sum(C.vertex_packing(q).values()) == rho
    for f, kind in ((C.edge_packing(q), "packing"), (C.vertex_packing(q), "packing"), (C.edge_cover(q), "cover"), (C.vertex_cover(q), "cover")):
        assert C.is_feasible(q, f, kind)


def test_all_small_graphs():
    n = 0
    for q in simple_graphs():
        n += 1
        tau, rho, k = C.tau_star(q), C.rho_star(q), len(q.vars)
        assert tau + rho == k and tau <= Fraction(k, 2) <= rho
        for f in (C.half_integral_packing(q), C._by_matching(q)):
            assert C.is_feasible(q, f, "packing") and sum(f.values()) == tau
        f = C.half_integral_packing(q)
        cycles = C.odd_cycles(q, f)
        touched = [v for c in cycles for v in {v for m in c for v in q.atom(m).vars}]
        assert len(touched) == len(set(touched)) and sum(map(len, cycles)) == sum(w == H for w in f.values())
        free = C.slack_vars(q, f)
        assert rho == Fraction(k + len(free), 2)
        a, b = C.slack_split(q, f)
        if free and b.atoms:
            assert len(free) + C.rho_star(b) == rho
        for c in cycles:
            x = q.atom(c[0]).vars[0]
            opened = C.open_cycles(q, f, [x])
            rest = residual(q, [x])
            sums = {v: sum(opened[a.name] for a in rest.on(v) if len(a.vars) == 2) for m in c for v in rest.atom(m).vars}
            assert all(s == 1 for s in sums.values())
    assert n > 400


def test_star_budget():
    """Two slack variables on one neighbour: both parts of the budget together are p."""
    q = JoinQuery.of("s", SHAPES["star3"][0])
    f = C.half_integral_packing(q)
    free = C.slack_vars(q, f)
    _, b = C.slack_split(q, f)
    assert len(free) == 2 and Fraction(len(free)) + C.rho_star(b) == C.rho_star(q)


def test_structure():
    q = JoinQuery.of("c", "a(w,x), b(x,y), c(y,z)")
    assert degree(q, "x") == 2 and max_degree(q) == 2
    assert [len(a.vars) for a in residual(q, "xy").atoms] == [1, 0, 1]
    assert isolated_vars(residual(q, "xy")) == {"w", "z"}
    q = JoinQuery.of("d", "r(x,y), s(y,z), t(y), u(x,y)")
    kept, hosts = absorb(q)
    assert [a.name for a in kept.atoms] == ["r", "s"] and hosts == {"t": ["r", "s"], "u": ["r"]}
    assert is_simple(kept) and not is_simple(q) and guard_atom(q) is None
    assert guard_atom(JoinQuery.of("g", "t(x,y,z), s(x,y)")).name == "t"
    assert len(components(JoinQuery.of("p", "a(x,y), b(z), c(y,w)"))) == 2


def test_query_text_and_rewrites():
    q = JoinQuery.of("t", "e(x,y), e(y,z), e(z,x)")
    assert [a.name for a in q.atoms] == ["e", "e_2", "e_3"]
    with pytest.raises(ValueError):
        q.check_plain()
    split_self_joins(q).check_plain()
    n, equal = normalise_atoms(JoinQuery.of("r", "e(x,x), f(x,y)"))
    assert n.atoms[0].vars == ("x",) and equal == {"e": [(0, 1)]}
    for bad in ("e(x", "e x", ""):
        with pytest.raises(ValueError):
            JoinQuery.of("b", parse_atoms(bad))


def test_shares():
    q = JoinQuery.of("t", SHAPES["triangle"][0])
    shares = C.round_shares(q, C.cover_shares(q, dict.fromkeys(q.vars, H), 64), 64)
    assert shares == {"x": 4, "y": 4, "z": 4}
    uneven = C.best_shares(q, 64, {"a": 1_000_000, "b": 10, "c": 10})
    assert uneven["x"] * uneven["y"] >= 32 and uneven["x"] * uneven["y"] * uneven["z"] <= 64
