"""Benchmark decontamination: SimHash of item-sized windows, found by multi-index Hamming blocks, then exact similarity.

A window of as many words as an item matches when its bag of word shingles has a weighted Jaccard similarity of THRESHOLD
or more with the item's (weights are multiplicities). Such a window shares a shingle with the item, so only windows near a
shared shingle are fingerprinted: that loses none. A text of fewer words than the item is one window itself, and is compared
with each such item that it shares a shingle with. Fingerprints of 64 bits within RADIUS are found for sure: they agree in
at least one of RADIUS + 1 blocks.
Null, empty and wordless texts and items match nothing; fewer words than a shingle make one shingle; documents are scanned
whole; repeated rows give repeated results; items repeated under one id count once; empty tables give no rows.
"""

from __future__ import annotations

import re
import uuid
from collections import Counter
from collections.abc import Iterator
from hashlib import blake2b
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_text, small_batches

SHINGLE, THRESHOLD, RADIUS, BITS = 5, 0.8, 20, 64
#: Items, and bytes of their texts, broadcast at once; more are taken in blocks, each with a pass of its own over the documents.
ITEM_BLOCK, ITEM_BYTES = 20_000, 32 << 20
SCHEMA = "doc_id long, item_id long, first_word long, n_words long, similarity double, hamming int"
_WORD = re.compile(r"\w+")


def words_of(text: str | None) -> list[str]:
    return _WORD.findall((text or "").lower())


def shingles(words: list[str], k: int = SHINGLE) -> list[str]:
    return [" ".join(words[i : i + k]) for i in range(len(words) - k + 1)] or ([" ".join(words)] if words else [])


def votes(parts: list[str]) -> np.ndarray:
    """A row of +1 and -1 for each shingle."""
    raw = b"".join(blake2b(s.encode("utf-8", "replace"), digest_size=BITS // 8).digest() for s in parts)
    return np.unpackbits(np.frombuffer(raw, dtype=np.uint8)).reshape(len(parts), BITS).astype(np.int32) * 2 - 1


def fingerprint(sums: np.ndarray) -> np.ndarray:
    """Sums of votes (rows) to 64-bit integers."""
    return np.packbits(sums > 0, axis=-1).view(">u8").astype(np.uint64).ravel()


def weighted_jaccard(a: Counter, b: Counter) -> float:
    both = sum((a & b).values())
    return both / (sum(a.values()) + sum(b.values()) - both) if both else 0.0


class HammingBlocks:
    """Fingerprints under each of radius + 1 blocks of their bits; a query meets all within the radius."""

    def __init__(self, prints: np.ndarray, radius: int = RADIUS):
        self.prints, self.radius = prints, radius
        edges = [BITS * i // (radius + 1) for i in range(radius + 2)]
        self.blocks = [(np.uint64(a), np.uint64((1 << (b - a)) - 1)) for a, b in zip(edges, edges[1:])]
        self.tables: list[dict[int, np.ndarray]] = []
        for shift, mask in self.blocks:
            keys = (prints >> shift) & mask
            order = np.argsort(keys, kind="stable")
            cuts = np.flatnonzero(np.diff(keys[order])) + 1
            self.tables.append({int(keys[g[0]]): g for g in np.split(order, cuts) if len(g)})

    def near(self, query: np.uint64) -> list[tuple[int, int]]:
        """Places and distances of all fingerprints within the radius."""
        found = [g for (shift, mask), t in zip(self.blocks, self.tables) if (g := t.get(int(query >> shift & mask))) is not None]
        if not found:
            return []
        places = np.unique(np.concatenate(found))
        distance = np.bitwise_count(self.prints[places] ^ query)
        keep = distance <= self.radius
        return list(zip(places[keep].tolist(), distance[keep].tolist()))


class Detector:
    def __init__(self, items: list[tuple[int, str | None]], threshold: float = THRESHOLD, radius: int = RADIUS):
        self.threshold = threshold
        self.ids, self.words, self.bags = [], [], []
        for key, text in items:
            if w := words_of(text):
                self.ids.append(key)
                self.words.append(w)
                self.bags.append(Counter(shingles(w)))
        self.vocab = {w: i for i, w in enumerate(dict.fromkeys(w for ws in self.words for w in ws), 1)}
        self.where: dict[str, set[int]] = {}
        for i, bag in enumerate(self.bags):
            for s in bag:
                self.where.setdefault(s, set()).add(i)
        self.short = [i for i, w in enumerate(self.words) if len(w) < SHINGLE]
        self.lengths: dict[int, list[int]] = {}
        for i, w in enumerate(self.words):
            self.lengths.setdefault(len(w), []).append(i)
        self.index = {n: HammingBlocks(fingerprint(np.stack([votes([*self.bags[i].elements()]).sum(0) for i in own])), radius) for n, own in self.lengths.items()}

    def _anchors(self, words: list[str]) -> list[int]:
        """Places of shingles that some item has."""
        known = np.fromiter(map(self.vocab.get, words, repeat(0)), dtype=np.int32, count=len(words)) > 0
        run = known[: len(words) - SHINGLE + 1].copy()
        for j in range(1, SHINGLE):
            run &= known[j : len(words) - SHINGLE + 1 + j]
        return [p for p in np.flatnonzero(run).tolist() if " ".join(words[p : p + SHINGLE]) in self.where]

    def _fits_whole(self, n: int, item: int) -> bool:
        """Whether a text of n words is shorter than the item, and not so short that it can't be alike."""
        most = len(self.words[item])
        return n < most and (n - SHINGLE + 1) / (most - SHINGLE + 1) >= self.threshold

    def scan(self, text: str | None) -> list[tuple[int, int, int, float, int]]:
        """Item id, first word, words, similarity and distance: the best window of each item that matches."""
        words = words_of(text)
        best: dict[int, tuple[int, int, int, float, int]] = {}

        def judge(place: int, item: int, distance: int, start: int, n: int) -> None:
            alike = weighted_jaccard(Counter(shingles(words[start : start + n])), self.bags[item])
            key = self.ids[item]
            if alike >= self.threshold and (key not in best or (-alike, start) < (-best[key][3], best[key][1])):
                best[key] = (key, start, n, alike, distance)

        if len(words) >= SHINGLE and (anchors := self._anchors(words)):
            spans: dict[int, list[tuple[int, int]]] = {}  # by item length: runs of window starts to look at
            longer: set[int] = set()  # items that the whole text is the window for
            for p in anchors:
                longer.update(i for i in self.where[" ".join(words[p : p + SHINGLE])] if self._fits_whole(len(words), i))
                for n in {len(self.words[i]) for i in self.where[" ".join(words[p : p + SHINGLE])]}:
                    low, high = max(0, p + SHINGLE - n), min(p, len(words) - n)
                    if low <= high:
                        runs = spans.setdefault(n, [])
                        if runs and low <= runs[-1][1] + 1:
                            runs[-1] = (runs[-1][0], max(high, runs[-1][1]))
                        else:
                            runs.append((low, high))
            for n, runs in spans.items():
                index, own = self.index[n], self.lengths[n]
                for low, high in runs:
                    for at in range(low, high + 1, 4096):
                        end = min(high, at + 4095)
                        sums = np.cumsum(votes(shingles(words[at : end + n])), axis=0)
                        width = n - SHINGLE + 1
                        window = sums[width - 1 :] - np.concatenate([np.zeros((1, BITS), dtype=np.int32), sums[: -width if width < len(sums) else 0]])[: len(sums) - width + 1]
                        for j, f in enumerate(fingerprint(window)):
                            for place, distance in index.near(f):
                                judge(place, own[place], distance, at + j, n)
            if longer:
                own_print = fingerprint(votes(shingles(words)).sum(0, keepdims=True))[0]
                for i in sorted(longer):
                    n = len(self.words[i])
                    judge(0, i, int(np.bitwise_count(self.index[n].prints[self.lengths[n].index(i)] ^ own_print)), 0, len(words))
        if self.short and len(words):
            starts: dict[str, list[int]] = {}
            for i, w in enumerate(words):
                starts.setdefault(w, []).append(i)
            for i in self.short:
                n = len(self.words[i])
                for s in starts.get(self.words[i][0], ()):
                    if words[s : s + n] == self.words[i]:
                        judge(0, i, 0, s, n)
                        break
        return sorted(best.values())


def _item_blocks(benchmark: DataFrame, item_col: str, item_text_col: str) -> Iterator[list[tuple[int, str | None]]]:
    """The items in blocks of about ITEM_BLOCK, which bounds what is broadcast at once."""
    items = benchmark.select(F.col(item_col).cast("long").alias("item_id"), F.col(item_text_col).cast("string").alias("item")).distinct()
    n, size = items.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.octet_length("item")), F.lit(0))).first()
    blocks = max(1, -(-n // ITEM_BLOCK), -(-size // ITEM_BYTES))
    for b in range(blocks):
        rows = items.where(F.pmod(F.xxhash64("item_id", "item"), F.lit(blocks)) == b).collect()
        yield sorted(((r[0], r[1]) for r in rows), key=str)


_READY: dict[str, Detector] = {}


def _ready(shipped, threshold: float, radius: int) -> Detector:
    """One detector for all tasks of a worker that take the same items."""
    key, items = shipped.value
    if key not in _READY:
        _READY.clear()
        _READY[key] = Detector(items, threshold, radius)
    return _READY[key]


def contaminated(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, radius: int = RADIUS, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """One row per document and item whose text it holds: the best window, its similarity and its fingerprint's distance."""
    spark = docs.sparkSession
    small_batches(spark)
    source, out = id_text(docs, id_col, text_col), None
    for items in _item_blocks(benchmark, item_col, item_text_col):
        shipped = spark.sparkContext.broadcast((uuid.uuid4().hex, items))

        def run(batches: Iterator[pa.RecordBatch], shipped=shipped) -> Iterator[pa.RecordBatch]:
            detector = _ready(shipped, threshold, radius)
            for batch in batches:
                found = [(key, *hit) for key, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()) for hit in detector.scan(text)]
                if found:
                    types = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.int32())
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found), types)], names=["doc_id", "item_id", "first_word", "n_words", "similarity", "hamming"])

        part = source.mapInArrow(run, SCHEMA)
        out = part if out is None else out.unionByName(part)
    return out


def clean(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, radius: int = RADIUS, text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """The documents that hold no item, all columns as they are; nothing is shuffled."""
    spark = docs.sparkSession
    small_batches(spark)
    for items in _item_blocks(benchmark, item_col, item_text_col):
        shipped = spark.sparkContext.broadcast((uuid.uuid4().hex, items))

        def run(batches: Iterator[pa.RecordBatch], shipped=shipped) -> Iterator[pa.RecordBatch]:
            detector = _ready(shipped, threshold, radius)
            for batch in batches:
                yield batch.filter(pa.array([not detector.scan(t) for t in batch.column(text_col).to_pylist()], pa.bool_()))

        docs = docs.mapInArrow(run, docs.schema)
    return docs
