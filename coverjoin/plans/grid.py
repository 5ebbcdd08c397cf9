"""The server space: hash coordinates, placement of rows on servers, local joins there, and the meter of loads.

A logical server is an integer; placing puts the rows of server s in the partition of that number (modulo their count).
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

SERVER = "_server"
#: Candidates that a server extends in one step, facts that it holds beside the atoms that it keeps.
STEP, HELD = 200_000, 500_000


def _seed(var: str, seed: int) -> int:
    return reduce(lambda h, c: (h * 131 + ord(c)) % 2_147_483_629, var, seed * 7919 + 17)


def coordinate(var: str, share: Column | int, seed: int) -> Column:
    """A value's place along its variable's dimension."""
    share = F.lit(share) if isinstance(share, int) else share
    return F.pmod(F.xxhash64(F.col(var), F.lit(_seed(var, seed))), share.cast("long")).cast("int")


def route(df: DataFrame, vars: Iterable[str], dims: dict[str, Column | int], base: Column | int = 0, seed: int = 0) -> DataFrame:
    """A copy of each row for every server whose coordinates agree with the row's values; dims may differ from row to row."""
    own = set(vars)
    at, radix, copies = F.lit(base) if isinstance(base, int) else base, F.lit(1), []
    for var, share in dims.items():
        if isinstance(share, int) and share == 1:
            continue
        size = F.lit(share) if isinstance(share, int) else share
        if var in own:
            at = at + coordinate(var, share, seed) * radix
        else:
            copies.append((size, radix))
        radix = radix * size
    out = df.withColumn(SERVER, at.cast("int"))
    for size, step in copies:  # sizes are 1 or more, so the sequence never runs down
        out = out.withColumn("_copy", F.explode(F.sequence(F.lit(0), (size - 1).cast("int")))).withColumn(SERVER, (F.col(SERVER) + F.col("_copy") * step).cast("int")).drop("_copy")
    return out


def everywhere(df: DataFrame, p: int) -> DataFrame:
    """A copy of each row for every server: what a broadcast sends, for the meter."""
    return df.withColumn(SERVER, F.explode(F.sequence(F.lit(0), F.lit(p - 1))))


def place(df: DataFrame, p: int) -> DataFrame:
    """One exchange, after which joins and aggregates by server need none."""
    return df.repartitionById(max(1, p), F.col(SERVER))


@dataclass
class Meter:
    """What each round sends where: routed relations, from which loads are counted when asked for."""

    parts: list[tuple[int, str, DataFrame]] = field(default_factory=list)

    def add(self, round: int, label: str, routed: DataFrame) -> None:
        self.parts.append((round, label, routed))

    def table(self) -> DataFrame:
        """round, relation, server, tuples."""
        counted = [df.groupBy(F.col(SERVER).alias("server")).agg(F.count(F.lit(1)).alias("tuples")).select(F.lit(r).alias("round"), F.lit(n).alias("relation"), "server", "tuples") for r, n, df in self.parts]
        return reduce(DataFrame.unionByName, counted)

    def by_round(self) -> DataFrame:
        """The load of each round: most tuples at one server; with all tuples sent and servers used."""
        each = self.table().groupBy("round", "server").agg(F.sum("tuples").alias("tuples"))
        return each.groupBy("round").agg(F.max("tuples").alias("load"), F.sum("tuples").alias("sent"), F.countDistinct("server").alias("servers"))

    def load(self) -> int:
        return self.by_round().agg(F.max("load")).first()[0] or 0

    def rounds(self) -> int:
        return len({r for r, _, _ in self.parts})


def connected_order(parts: list[tuple[DataFrame, tuple[str, ...]]]) -> list[tuple[DataFrame, tuple[str, ...]]]:
    """Parts so that each shares a variable with one before it, where it can; larger overlaps first."""
    left, out, seen = list(parts), [], set()
    while left:
        nxt = max(left, key=lambda p: (len(seen & set(p[1])), -left.index(p)))
        left.remove(nxt)
        out.append(nxt)
        seen |= set(nxt[1])
    return out


def local_join(parts: list[tuple[DataFrame, tuple[str, ...]]], keys: list[str], p: int, given: bool = False) -> DataFrame:
    """Placed parts joined on keys and shared variables, in the given order or by overlaps: the placement serves every join."""
    ordered = parts if given else connected_order(parts)
    out, seen = place(ordered[0][0], p), set(ordered[0][1])
    for df, vars in ordered[1:]:
        out = out.join(place(df, p), [*keys, *(v for v in vars if v in seen)])
        seen |= set(vars)
    return out


class Trie:
    """The tuples of one atom, columns in the order of the variables, as sorted arrays: at each depth the values that follow each
    node of the depth above, and where the values that follow each of them begin."""

    def __init__(self, columns: list[np.ndarray]):
        by = np.lexsort(columns[::-1])
        columns = [c[by] for c in columns]
        new = np.zeros(len(by), dtype=bool)
        new[:1] = True
        firsts = []
        for c in columns:
            new[1:] |= c[1:] != c[:-1]
            firsts.append(np.flatnonzero(new))
        self.values = [c[f] for c, f in zip(columns, firsts)]
        self.begin = [np.append(np.searchsorted(below, f), len(below)) for f, below in zip(firsts, firsts[1:])]

    def find(self, depth: int, lo: np.ndarray, hi: np.ndarray, wanted: np.ndarray) -> np.ndarray:
        """Places of wanted values between lo and hi, -1 where there is none: all are halved in step."""
        values, end = self.values[depth], hi
        while (open := lo < hi).any():
            mid = (lo + hi) >> 1
            less = open & (values[np.where(open, mid, 0)] < wanted)
            lo, hi = np.where(less, mid + 1, lo), np.where(open & ~less, mid, hi)
        there = lo < end
        there[there] = values[lo[there]] == wanted[there]
        return np.where(there, lo, -1)


def _bindings(tries: list[Trie], on: list[list[tuple[int, int]]], depth: int, made: list[np.ndarray], at: list[tuple[np.ndarray, np.ndarray]]) -> Iterator[list[np.ndarray]]:
    """All bindings of the variables from depth on, as columns, by parts of about STEP candidates. on has the atoms of each
    variable and how deep it stands in them, at the range of values that each atom allows next. Of each binding the atom with
    the fewest values is gone through, the others are searched."""
    if depth == len(on):
        yield made
        return
    sizes = np.stack([at[i][1] - at[i][0] for i, _ in on[depth]])
    least = np.argmin(sizes, axis=0)
    for k, (i, d) in enumerate(on[depth]):
        rows = np.flatnonzero((least == k) & (sizes[k] > 0))
        ends = np.cumsum(sizes[k][rows])
        cut = 0
        while cut < len(rows):
            before = int(ends[cut - 1]) if cut else 0
            to = max(cut + 1, int(np.searchsorted(ends, before + STEP, side="right")))
            own, n = rows[cut:to], sizes[k][rows[cut:to]]
            row = np.repeat(own, n)
            place = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n) + at[i][0][row]
            value = tries[i].values[d][place]
            places = {i: place}
            for j, e in on[depth]:
                if j != i:
                    found = tries[j].find(e, at[j][0][row], at[j][1][row], value)
                    keep = found >= 0
                    row, value = row[keep], value[keep]
                    places = {x: y[keep] for x, y in places.items()} | {j: found[keep]}
            cut = to
            if len(row):
                follow = [(lo[row], hi[row]) for lo, hi in at]
                for j, e in on[depth]:
                    if e < len(tries[j].begin):
                        follow[j] = (tries[j].begin[e][places[j]], tries[j].begin[e][places[j] + 1])
                yield from _bindings(tries, on, depth + 1, [*(m[row] for m in made), value], follow)


def _join_arrays(names: list[tuple[str, ...]], tries: list[Trie], order: list[str]) -> Iterator[list[np.ndarray]]:
    """All bindings of the variables in order; atoms are tries whose variables stand in that order."""
    on = [[(i, vs.index(x)) for i, vs in enumerate(names) if x in vs] for x in order]
    start = [(np.zeros(1, dtype=np.int64), np.full(1, len(t.values[0]))) for t in tries]
    return _bindings(tries, on, 0, [], start)


def multiway_join(parts: list[tuple[DataFrame, tuple[str, ...]]], order: list[str], p: int) -> DataFrame:
    """Variable at a time inside each server: parts are tagged and united first, then placed once and put in order of the first
    variable. A server keeps the atoms that don't have it, and takes the others by runs of its values, HELD facts or so at a
    time (more, where one value has more), so they may be larger than its memory."""
    kinds = {v: df.schema[v].dataType for df, vs in parts for v in vs}
    kind = "bigint" if all(isinstance(k, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)) for k in kinds.values()) else "string"
    names = [tuple(sorted(vs, key=order.index)) for _, vs in parts]
    width, first = max(map(len, names)), order[0]
    tagged = []
    for i, ((df, _), vs) in enumerate(zip(parts, names)):
        own = [F.col(f"`{vs[j]}`").cast(kind) if j < len(vs) else F.lit(None).cast(kind) for j in range(width)]
        tagged.append(df.select(F.col(SERVER), F.lit(i).alias("_tag"), F.lit(first in vs).alias("_run"), *(c.alias(f"_c{j}") for j, c in enumerate(own))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes: dict[str, int] = {}
        texts: list[str] = []

        def numbers(column: pa.Array) -> np.ndarray:
            """Values as numbers: of texts, their place among those seen in this task."""
            if pa.types.is_integer(column.type):
                return column.fill_null(0).to_numpy(zero_copy_only=False)
            seen = column.dictionary_encode()
            for t in seen.dictionary.to_pylist():
                if t not in codes:
                    codes[t] = len(texts)
                    texts.append(t)
            of = np.array([codes[t] for t in seen.dictionary.to_pylist()] + [0], dtype=np.int64)
            return of[seen.indices.fill_null(len(of) - 1).to_numpy(zero_copy_only=False)]

        def made(held: list[np.ndarray], kept: dict[int, Trie]) -> Iterator[pa.RecordBatch]:
            """Results of the facts held, rows of tag and values, with the atoms that are kept."""
            rows = np.concatenate(held)
            tries = [kept.get(i) or Trie([rows[rows[:, 0] == i, 1 + j] for j in range(len(vs))]) for i, vs in enumerate(names)]
            if all(len(t.values[0]) for t in tries):
                for columns in _join_arrays(names, tries, order):
                    for at in range(0, len(columns[0]), STEP):
                        own = [c[at : at + STEP] for c in columns]
                        yield pa.RecordBatch.from_arrays([pa.array(c) if kind == "bigint" else pa.array([texts[x] for x in c.tolist()], pa.string()) for c in own], names=order)

        server, kept, held, n, due = None, None, [], 0, HELD
        for batch in batches:
            at = batch.column(0).to_numpy(zero_copy_only=False)
            runs = batch.column(2).to_numpy(zero_copy_only=False)
            rows = np.stack([batch.column(1).to_numpy(zero_copy_only=False).astype(np.int64), *(numbers(batch.column(3 + j)) for j in range(width))], axis=1)
            same = np.zeros(len(at), dtype=bool)  # rows that go on with the server of the row before, and with kept or run
            same[1:] = (at[1:] == at[:-1]) & (runs[1:] == runs[:-1])
            cuts = np.append(np.flatnonzero(~same), len(at))
            for lo, hi in zip(cuts.tolist(), cuts[1:].tolist()):
                if at[lo] != server:
                    if kept is not None:
                        yield from made(held, kept)
                    server, kept, held, n, due = at[lo], None, [], 0, HELD
                if runs[lo] and kept is None:
                    still = np.concatenate([*held, rows[:0]])
                    kept = {i: Trie([still[still[:, 0] == i, 1 + j] for j in range(len(vs))]) for i, vs in enumerate(names) if first not in vs}
                    held, n = [], 0
                held.append(rows[lo:hi])
                n += hi - lo
                if kept is not None and n >= due:
                    facts = np.concatenate(held)
                    other = np.flatnonzero(facts[:, 1] != facts[-1, 1])
                    whole = int(other[-1]) + 1 if len(other) else 0  # the last value's run may go on
                    if whole:
                        yield from made([facts[:whole]], kept)
                    held, n = [facts[whole:].copy()], len(facts) - whole
                    due = max(HELD, 2 * n)
        if kept is not None:
            yield from made(held, kept)

    united = place(reduce(DataFrame.unionByName, tagged), p).sortWithinPartitions(SERVER, "_run", F.when(F.col("_run"), F.col("_c0")))
    out = united.mapInArrow(run, ", ".join(f"`{v}` {kind}" for v in order))
    return out.select(*(F.col(f"`{v}`").cast(kinds[v]).alias(v) for v in order))
