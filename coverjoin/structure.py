"""What the shape of a query says: degrees, residuals, components, guards, containment."""

from __future__ import annotations

from collections.abc import Iterable

from .query import Atom, JoinQuery


def degree(q: JoinQuery, x: str) -> int:
    return len(q.on(x))


def max_degree(q: JoinQuery) -> int:
    return max((degree(q, x) for x in q.vars), default=0)


def residual(q: JoinQuery, gone: Iterable[str]) -> JoinQuery:
    """The query without some variables; atoms shrink, and one that has none left is kept as a Boolean."""
    gone = set(gone)
    return JoinQuery(q.name, tuple(Atom(a.name, tuple(v for v in a.vars if v not in gone), a.table) for a in q.atoms), tuple(v for v in q.head if v not in gone))


def restrict(q: JoinQuery, names: Iterable[str]) -> JoinQuery:
    """The query of some of the atoms."""
    names = set(names)
    atoms = tuple(a for a in q.atoms if a.name in names)
    own = {v for a in atoms for v in a.vars}
    return JoinQuery(q.name, atoms, tuple(v for v in q.head if v in own))


def isolated_vars(q: JoinQuery) -> set[str]:
    """Variables that stand in unary atoms only."""
    return {x for x in q.vars if all(len(a.set) == 1 for a in q.on(x))}


def components(q: JoinQuery) -> list[JoinQuery]:
    """Connected parts; Boolean atoms make a part of their own."""
    parts: list[tuple[set[str], list[str]]] = []
    for a in q.atoms:
        touched = [p for p in parts if p[0] & a.set or (not a.vars and not p[0])]
        merged = (set(a.vars).union(*(p[0] for p in touched)), [n for p in touched for n in p[1]] + [a.name])
        parts = [p for p in parts if p not in touched] + [merged]
    return [restrict(q, names) for _, names in parts]


def guard_atom(q: JoinQuery) -> Atom | None:
    """An atom with all variables of the query."""
    return next((a for a in q.atoms if a.set == set(q.vars)), None)


def is_simple(q: JoinQuery) -> bool:
    """Binary atoms only, none within another."""
    return all(len(a.set) == 2 for a in q.atoms) and len({a.set for a in q.atoms}) == len(q.atoms)


def absorb(q: JoinQuery) -> tuple[JoinQuery, dict[str, list[str]]]:
    """The atoms that no other contains, and for each absorbed atom all survivors that contain it.

    Of atoms with equal variables the first survives.
    """
    kept = [a for i, a in enumerate(q.atoms) if not any(a.set < b.set or (a.set == b.set and j < i) for j, b in enumerate(q.atoms) if j != i)]
    names = {a.name for a in kept}
    return restrict(q, names), {a.name: [b.name for b in kept if a.set <= b.set] for a in q.atoms if a.name not in names}


def least_order(q: JoinQuery, found: dict[str, tuple[int, dict[tuple[str, ...], int]]]) -> list[str]:
    """Atoms so that intermediates stay small: next always the one that gives each row so far the fewest partners, from the
    first atom that makes them least in all. The order changes no result."""

    def fan(a: Atom, seen: set[str]) -> float:
        n, d = found[a.name]
        on = tuple(v for v in a.vars if v in seen)
        return n / max(1, d[on]) if on else n

    def walk(first: Atom) -> tuple[float, list[str]]:
        out, seen, left = [first.name], set(first.vars), [a for a in q.atoms if a is not first]
        size = total = float(found[first.name][0])
        while left:
            a = min(left, key=lambda a: (not a.set & seen, fan(a, seen)))
            left.remove(a)
            size *= fan(a, seen)
            total += size
            out.append(a.name)
            seen |= a.set
        return total, out

    return min((walk(a) for a in q.atoms), key=lambda w: w[0])[1]
