"""N-gram Jaccard join by T-occurrence search over inverted lists, with DivideSkip.

Equal sets are one class. A shingle that only one document holds can't be shared, so a document with fewer shared
shingles than its required overlap has no partner and stops there. The others are grouped by the shingles of their
rarest-first prefixes (partners always share one); within a group, the lists of a document's shingles are split: the long
ones are only probed by binary search for candidates that the merged short ones bring close enough to the required
overlap. Groups with very many shingles are taken in blocks, every block against every block.
Links are exact on 64-bit shingle hashes; a union-find inside each block leaves a forest of links instead of all pairs.
A null text or one without words has an empty set and links with nothing; fewer words than a shingle make one; rows
repeated under one id count as one document; ties go to the least doc_id; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import dropping, id_text, semi, small_batches, spare, stage
from .components import connected_components
from .repeats import occurring

WORDS, PERCENT = 5, 80
#: Shingles in a block of a group; how much a longer list is worth skipping (a DivideSkip parameter).
BLOCK, SKIP = 400_000, 0.01
_MIX = np.uint64(0x9E3779B97F4A7C15)
REMEMBERED = 150_000


class _WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) >= REMEMBERED:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


_HASHES = _WordHashes()


def shingle_set(raw: bytes, k: int = WORDS) -> np.ndarray:
    """Distinct shingle hashes, ascending. bytes.lower and bytes.split know A-Z and the six blanks of ASCII only."""
    words = raw.lower().split()
    n = len(words)
    h = np.fromiter(map(_HASHES.__getitem__, words), dtype=np.uint64, count=n)
    if n > k:
        out = h[: n - k + 1].copy()
        for j in range(1, k):
            out = out * _MIX + h[j : n - k + 1 + j]
    elif n:
        out = h[:1].copy()
        for j in range(1, n):
            out = out * _MIX + h[j : j + 1]
        out += np.uint64(k - n)
    else:
        return h
    out ^= out >> np.uint64(29)
    out *= _MIX
    out ^= out >> np.uint64(32)
    return np.unique(out)


def required(n: int, percent: int = PERCENT) -> int:
    """The least overlap of a set of n with any partner, as the union has n elements at least."""
    return -(-percent * n // 100)


def _hashed(raw: bytes) -> tuple[bytes, np.ndarray]:
    h = shingle_set(raw)
    return blake2b(h.tobytes(), digest_size=16).digest(), h


class UnionFind:
    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, x: int) -> int:
        up = self.up
        while up[x] != x:
            up[x] = x = up[up[x]]
        return x

    def join(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        self.up[max(a, b)] = min(a, b)
        return a != b


def t_occurrence(sets: list[np.ndarray], percent: int = PERCENT, halves: np.ndarray | None = None) -> list[tuple[int, int]]:
    """A forest of links between sets of one group; with halves, only links between the first half (False) and the second."""
    n = len(sets)
    sizes = np.array([len(s) for s in sets])
    order = np.argsort(sizes, kind="stable")  # in order of size, a set meets its larger partners
    rank = np.empty(n, dtype=np.int64)
    rank[order] = np.arange(n)
    flat = np.concatenate([sets[i] for i in order])
    of = np.repeat(np.arange(n, dtype=np.int32), sizes[order])
    keys, key_of = np.unique(flat, return_inverse=True)
    by_key = np.argsort(key_of, kind="stable")
    lists = of[by_key]  # inverted lists, each ascending
    starts = np.searchsorted(key_of[by_key], np.arange(len(keys) + 1))
    lengths = np.diff(starts)
    size = sizes[order]
    ends = np.cumsum(size)
    side = halves[order] if halves is not None else None
    found, sets_of = [], UnionFind(n)
    for x in range(n):
        own = key_of[ends[x] - size[x] : ends[x]]
        own = own[lengths[own] > 1]
        need = required(int(size[x]), percent)
        if len(own) < need:
            continue
        last = int(np.searchsorted(size, 100 * size[x] // percent, side="right"))
        own = own[np.argsort(lengths[own], kind="stable")]
        # the long lists: fewer than the required overlap, more of them the longer they are
        skipped = int(need / (SKIP * np.log2(max(2, int(lengths[own[-1]]))) + 1))
        skipped = max(0, min(skipped, need - 1, len(own)))
        short, long = own[: len(own) - skipped], own[len(own) - skipped :]
        merged = np.concatenate([lists[starts[k] : starts[k + 1]] for k in short]) if len(short) else np.zeros(0, dtype=np.int32)
        merged = merged[(merged > x) & (merged < last)]
        if not len(merged):
            continue
        candidates, overlap = np.unique(merged, return_counts=True)
        near = overlap >= need - skipped
        candidates, overlap = candidates[near], overlap[near]
        if side is not None:
            other = side[candidates] != side[x]
            candidates, overlap = candidates[other], overlap[other]
        root = sets_of.find(x)
        apart = np.fromiter((sets_of.find(int(c)) != root for c in candidates), dtype=bool, count=len(candidates))
        candidates, overlap = candidates[apart], overlap[apart]
        for i, k in enumerate(long):
            if not len(candidates):
                break
            probed = lists[starts[k] : starts[k + 1]]
            at = np.searchsorted(probed, candidates)
            at[at == len(probed)] = 0
            overlap = overlap + (probed[at] == candidates)
            if i % 16 == 15:  # who can't reach it any more goes
                keep = overlap + (len(long) - i - 1) >= need
                candidates, overlap = candidates[keep], overlap[keep]
        linked = candidates[100 * overlap >= percent * (size[x] + size[candidates] - overlap)]
        for y in linked.tolist():
            if sets_of.join(x, y):
                found.append((int(order[x]), int(order[y])))
    return found


def _sets(docs: DataFrame, percent: int) -> DataFrame:
    """doc_id, set, and the shared part of its rarest-first prefix, from doc_id, text and the classes of its hashes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets, prefixes = [], []
            for text, classes in zip(batch.column("text").to_pylist(), batch.column("classes").to_pylist()):
                h = shingle_set(text.encode("utf-8", "replace"))
                c = np.frombuffer(classes, dtype=np.uint8)
                first = np.argsort(c, kind="stable")[: len(h) - required(len(h), percent) + 1]
                sets.append(h.tobytes())
                prefixes.append(h[first[c[first] > 0]].view(np.int64))
            _HASHES.clear()
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([len(s) // 8 for s in sets], pa.int64()), pa.array(sets, pa.binary()), pa.array(prefixes, pa.list_(pa.int64()))], names=["doc_id", "n", "shingles", "prefix"])

    return docs.select("doc_id", "text", "classes").mapInArrow(run, "doc_id long, n long, shingles binary, prefix array<long>")


def _links(blocks: DataFrame, percent: int) -> DataFrame:
    """Links from groups of doc_id, shingles and half (0, 1; null: one block against itself)."""

    def run(table: pa.Table) -> pa.Table:
        ids = table.column("doc_id").to_numpy()
        half = table.column("half").to_pylist()
        order = np.argsort(ids, kind="stable")
        sets = [np.frombuffer(s, dtype=np.uint64) for s in table.column("shingles").to_pylist()]
        found = t_occurrence([sets[i] for i in order], percent, None if half[0] is None else np.array([half[i] == 1 for i in order]))
        ids = ids[order]
        return pa.table([pa.array([int(ids[a]) for a, _ in found], pa.int64()), pa.array([int(ids[b]) for _, b in found], pa.int64())], names=["a", "b"])

    return blocks.groupBy("part", "i", "j").applyInArrow(run, "a long, b long")


def similarity_classes(docs: DataFrame, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id for every row, and the digest of its set."""
    spark = docs.sparkSession
    small_batches(spark)
    source = id_text(docs, id_col, text_col)
    with dropping() as keep:
        known = keep(stage(occurring(source, _hashed, lambda n, c: np.count_nonzero(c) >= required(n, percent)), "shingled"))
        members = known.where("n > 0").groupBy("digest").agg(F.min("doc_id").alias("first"), F.min(F.when(F.col("classes").isNotNull(), F.col("doc_id"))).alias("rep"))
        members = stage(members, "classes")
        reps = members.where("rep is not null").select(F.col("rep").alias("doc_id"))
        chosen = semi(source.where("text is not null and doc_id is not null"), reps, reps.count())
        classes = known.where("classes is not null").select("doc_id", "classes").join(reps, "doc_id", "left_semi").dropDuplicates(["doc_id"])
        sets = stage(_sets(chosen.dropDuplicates(["doc_id"]).join(classes.hint("merge"), "doc_id"), percent), "sets")

        lists = sets.select("doc_id", F.explode("prefix").alias("h"))
        hubs = lists.groupBy("h").agg(F.min("doc_id").alias("hub"), F.max("doc_id").alias("top")).where("hub <> top").drop("top")
        near = lists.join(hubs, "h").where("doc_id <> hub").select(F.col("hub").alias("a"), F.col("doc_id").alias("b")).distinct()
        groups = stage(connected_components(near), "groups").select(F.col("node").alias("doc_id"), F.col("root").alias("part"))

        grouped = sets.select("doc_id", "n", "shingles").join(groups, "doc_id")
        parts = groups.join(sets.select("doc_id", "n"), "doc_id").groupBy("part").agg(F.greatest(F.lit(1), F.ceil(F.sum("n") / BLOCK)).cast("int").alias("k"))
        own = F.pmod(F.xxhash64("doc_id"), F.col("k")).cast("int")
        dealt = grouped.join(parts, "part").withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("k") - 1)))
        dealt = dealt.select("part", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), F.when(F.col("own") == F.col("other"), F.lit(None)).otherwise((F.col("own") > F.col("other")).cast("int")).alias("half"), "doc_id", "shingles")
        links = stage(_links(dealt, percent), "links")

        roots = connected_components(links).select(F.col("node").alias("rep"), "root")
        members = keep(stage(members.join(roots, "rep", "left").select("digest", "first", F.col("root")), "rooted"))
    least = members.where("root is not null").groupBy("root").agg(F.min("first").alias("least"))
    named = members.join(least, "root", "left").select("digest", F.coalesce("least", "first").alias("component_id"))
    # an empty set stands for itself alone
    joined = known.select("doc_id", "n", F.when(F.col("n") > 0, F.col("digest")).alias("digest")).join(named, "digest", "left")
    restored = F.when(F.col("doc_id") != -(1 << 63), F.col("doc_id"))
    return joined.select(restored.alias("doc_id"), F.col("n").alias("n_shingles"), F.coalesce("component_id", restored).alias("component_id"), "digest")


def first_of_each(docs: DataFrame, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that are the first of their component, all columns kept; of rows repeated under one id all stay."""
    key = spare("gone_id", docs)
    gone = similarity_classes(docs, percent, id_col, text_col).where("doc_id <> component_id").select(F.col("doc_id").alias(key)).distinct()
    return docs.join(gone, docs[id_col].cast("long") == gone[key], "left_anti")
