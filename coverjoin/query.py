"""Join queries: atoms over variables, with the checks and rewrites that need no data."""

from __future__ import annotations

import re
from dataclasses import dataclass


@dataclass(frozen=True)
class Atom:
    """One relation of a query: its name there, its variables in order, and the stored table it reads."""

    name: str
    vars: tuple[str, ...]
    table: str = ""

    def __post_init__(self) -> None:
        if not self.table:
            object.__setattr__(self, "table", self.name)

    @property
    def set(self) -> frozenset[str]:
        return frozenset(self.vars)


@dataclass(frozen=True)
class JoinQuery:
    """A full natural join. Atoms are told apart by name; the head lists the variables in output order."""

    name: str
    atoms: tuple[Atom, ...]
    head: tuple[str, ...]

    @staticmethod
    def of(name: str, atoms: list[tuple] | str, head: list[str] | None = None) -> JoinQuery:
        """From (name, vars[, table]) triples or from text such as ``"r(x, y), s(y, z)"``."""
        made = parse_atoms(atoms) if isinstance(atoms, str) else [a if isinstance(a, Atom) else Atom(a[0], tuple(a[1]), a[2] if len(a) > 2 else "") for a in atoms]
        order = list(dict.fromkeys(v for a in made for v in a.vars))
        q = JoinQuery(name, tuple(made), tuple(head) if head is not None else tuple(order))
        if len({a.name for a in made}) != len(made):
            raise ValueError("atoms need names of their own: see split_self_joins")
        if not made:
            raise ValueError("a query has at least one atom")
        if missing := set(q.head) - set(order):
            raise ValueError(f"the head names variables that no atom has: {sorted(missing)}")
        return q

    @staticmethod
    def from_sql(text: str, name: str = "sql") -> JoinQuery:
        """From a natural join in SQL: ``SELECT * FROM r AS a(x, y) NATURAL JOIN s AS b(y, z)``. A list of columns in place of
        the star is the head; a relation's alias is its atom's name, so one relation may stand under several."""
        whole = re.fullmatch(r"\s*SELECT\s+(DISTINCT\s+)?(.+?)\s+FROM\s+(.+?)\s*;?\s*", text, re.I | re.S)
        if not whole:
            raise ValueError("expected SELECT columns FROM relation AS alias(columns) NATURAL JOIN ...")
        atoms = []
        for part in re.split(r"\s+NATURAL\s+JOIN\s+", whole[3], flags=re.I):
            one = re.fullmatch(r"(\w+)\s+(?:AS\s+)?(\w+)\s*\(([^()]*)\)", part.strip(), re.I)
            if not one or not all(re.fullmatch(r"\w+", v.strip()) for v in one[3].split(",")):
                raise ValueError(f"not a relation with an alias and its columns: {part.strip()!r}")
            atoms.append(Atom(one[2], tuple(v.strip() for v in one[3].split(",")), one[1]))
        head = None if whole[2].strip() == "*" else [v.strip() for v in whole[2].split(",")]
        q = JoinQuery.of(name, atoms, head)
        if not q.is_full and not whole[1]:
            raise ValueError("a head without all variables needs SELECT DISTINCT: relations are sets")
        return q

    @property
    def vars(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(v for a in self.atoms for v in a.vars))

    @property
    def is_full(self) -> bool:
        return set(self.head) == set(self.vars)

    def atom(self, name: str) -> Atom:
        return next(a for a in self.atoms if a.name == name)

    def on(self, x: str) -> list[Atom]:
        return [a for a in self.atoms if x in a.vars]

    def check_plain(self) -> None:
        """Full, no table twice, no variable twice in an atom: what the algorithms start from."""
        if not self.is_full:
            raise ValueError("the head leaves variables out: join in full, then project_head")
        if len({a.table for a in self.atoms}) != len(self.atoms):
            raise ValueError("a table occurs twice: split_self_joins makes copies")
        if any(len(a.set) != len(a.vars) for a in self.atoms):
            raise ValueError("an atom repeats a variable: normalise_atoms filters it")


_ATOM = re.compile(r"\s*(\w+)\s*\(([^()]*)\)\s*(?:,|$)")


def parse_atoms(text: str) -> list[Atom]:
    """Atoms from text; a table that comes again gets a numbered name."""
    at, out, seen = 0, [], {}
    while at < len(text.rstrip()):
        m = _ATOM.match(text, at)
        if not m:
            raise ValueError(f"no atom at {text[at:]!r}")
        table = m[1]
        seen[table] = seen.get(table, 0) + 1
        names = tuple(v.strip() for v in m[2].split(",") if v.strip())
        out.append(Atom(table if seen[table] == 1 else f"{table}_{seen[table]}", names, table))
        at = m.end()
    return out


def split_self_joins(q: JoinQuery) -> JoinQuery:
    """Copies under names of their own for a table that occurs twice; the bound on the load no longer says it is optimal."""
    return JoinQuery(q.name, tuple(Atom(a.name, a.vars, a.name) for a in q.atoms), q.head)


def normalise_atoms(q: JoinQuery) -> tuple[JoinQuery, dict[str, list[tuple[int, int]]]]:
    """Atoms without repeated variables, and for each the pairs of positions that must be equal."""
    equal: dict[str, list[tuple[int, int]]] = {}
    atoms = []
    for a in q.atoms:
        first = {v: a.vars.index(v) for v in a.vars}
        equal[a.name] = [(first[v], i) for i, v in enumerate(a.vars) if first[v] != i]
        atoms.append(Atom(a.name, tuple(dict.fromkeys(a.vars)), a.table))
    return JoinQuery(q.name, tuple(atoms), q.head), {k: v for k, v in equal.items() if v}
