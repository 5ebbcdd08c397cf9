"""Removal of repeated byte strings, by maximal repeats of an enhanced suffix array.

Every string of LENGTH bytes holds one of the anchors that its text selects by content alone: places whose hash of GRAM
bytes is least in some run of LENGTH - GRAM + 1 places. So equal strings share an anchor. Anchors that occur once end
there; around the others the bytes that a string of LENGTH with this anchor can reach are brought together by anchor.
There a suffix array of the distinct surroundings with its common-prefix lengths is scanned with a stack: intervals of
the common-prefix tree whose occurrences differ on the left are the maximal repeats, each with all its occurrences, and
every occurrence of a repeat of LENGTH or more but the first is marked. Surroundings that are equal as a whole are told
apart by their place only, and in a chunk only the first of them is sent.
Equal texts are one text: all but the first lose everything that LENGTH allows. A null text counts as empty; texts shorter
than LENGTH lose nothing; rows repeated under one id count as one document; matches never cross documents; an empty table
gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BROADCAST_ROWS, dropping, id_text, semi, sliced, small_batches, stage
from .repeats import CHUNK_BYTES, bucket_of, occurring

LENGTH, GRAM = 100, 36
RUN = LENGTH - GRAM + 1
#: From this class on (a count of some thousands) an anchor is narrowed by the bytes on one side of it.
HOT = 1 + 4 * 12
_LETTERS = np.random.default_rng(20).integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = np.uint64(0xD6E8FEB86659FD93)
MARKS = "doc_id long, start long, end long"
SENT = "bucket int, payload binary"


def gram_hashes(raw: np.ndarray, n: int = GRAM) -> np.ndarray:
    """A polynomial hash of the n bytes from every place, by doubling."""
    h, width, power, out, done = _LETTERS[raw], 1, _BASE, None, 0
    while n:
        if n & 1:  # append this block to what is done
            if out is None:
                out, done = h, width
            else:
                m = len(raw) - done - width + 1
                out = out[:m] * power + h[done : done + m] if m > 0 else h[:0]
                done += width
        n >>= 1
        if n:
            m = len(raw) - 2 * width + 1
            h = h[:m] * power + h[width : width + m] if m > 0 else h[:0]
            power, width = np.uint64(int(power) ** 2 & (1 << 64) - 1), 2 * width
    x = out ^ (out >> np.uint64(31))
    return (x * _BASE) ^ (x >> np.uint64(29))


def _sliding(x: np.ndarray, w: int, f) -> np.ndarray:
    """f (minimum or maximum) over every run of w."""
    width = 1
    while 2 * width <= w:
        x = f(x[:-width], x[width:])
        width *= 2
    return f(x[: len(x) - (w - width)], x[w - width :]) if w > width else x


def anchors(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places and hashes of the anchors of a text."""
    if len(raw) < LENGTH:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.uint64)
    h = gram_hashes(raw)
    least = _sliding(h, RUN, np.minimum)
    pad = np.zeros(RUN - 1, dtype=np.uint64)
    reach = _sliding(np.concatenate([pad, least, pad]), RUN, np.maximum)
    at = np.flatnonzero(reach == h)
    return at, h[at]


def _hashed(raw: bytes) -> tuple[bytes, np.ndarray]:
    _, h = anchors(np.frombuffer(raw, dtype=np.uint8))
    return blake2b(raw, digest_size=16).digest(), np.sort(h)


def _order(text: np.ndarray, starts: np.ndarray, room: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes at ``starts`` in order of their first ``most`` bytes or more, and each one's common-prefix length with the one
    before it, never longer than either's ``room``. Ranks of 8, 16, 32 and 64 bytes come by doubling."""
    wide = 64 * (-(-most // 64)) + 128
    t = np.concatenate([text, np.zeros(wide, dtype=np.uint8)]).astype(np.uint64)
    levels: list[tuple[int, np.ndarray]] = [(1, t)]
    while levels[-1][0] < 8:
        width, v = levels[-1]
        levels.append((2 * width, v[:-width] << np.uint64(8 * width) | v[width:]))
    width, r = 8, np.unique(levels[-1][1], return_inverse=True)[1].astype(np.int64)
    while True:
        levels.append((width, r))
        if width == 64:
            break
        m = len(r) - width
        r = np.unique(r[:m] * (len(r) + 1) + r[width:], return_inverse=True)[1].astype(np.int64)
        width *= 2
    blocks = -(-most // 64)
    sa = starts[np.lexsort([r[starts + 64 * b] for b in range(blocks - 1, -1, -1)])] if len(starts) else starts
    a, c = sa[:-1], sa[1:]
    depth, live = np.zeros(len(a), dtype=np.int64), np.ones(len(a), dtype=bool)
    for width, v in [levels[-1]] * blocks + levels[-2::-1]:
        x, y = np.minimum(a + depth, len(v) - 1), np.minimum(c + depth, len(v) - 1)
        equal = (v[x] == v[y]) & (depth < most) & live
        depth = np.where(equal, depth + width, depth)
    left = np.zeros(len(text) + 1, dtype=np.int64)
    left[starts] = room
    lcp = np.concatenate([[0], np.minimum(depth, np.minimum(left[a], left[c]))]) if len(sa) else np.zeros(0, dtype=np.int64)
    return sa, lcp


_UNSET, _SEVERAL = -2, -1


def _joined(a: int, b: int) -> int:
    return b if a == _UNSET or a == b else a if b == _UNSET else _SEVERAL


def tree_scan(lcp: list[int], before: list[int]) -> Iterator[tuple[int, int, int]]:
    """Intervals (height, first, end) of the common-prefix tree with more than one letter before their occurrences.

    A stack holds the open intervals with the letter before so far; a letter of -1 is one unlike all others.
    """
    n = len(lcp)
    stack = [[0, 0, _UNSET]]
    for i in range(1, n + 1):
        height = lcp[i] if i < n else 0
        first, own = i - 1, before[i - 1]
        while stack[-1][0] > height:
            top, first, held = stack.pop()
            own = _joined(held, own)
            if own == _SEVERAL:
                yield top, first, i
        if stack[-1][0] < height:
            stack.append([height, first, own])
        else:
            stack[-1][2] = _joined(stack[-1][2], own)


def maximal_repeats(text: bytes, least: int = LENGTH) -> Iterator[tuple[int, list[int]]]:
    """Length and all places of every maximal repeat of a text of at least ``least`` bytes."""
    t = np.frombuffer(text, dtype=np.uint8)
    n = len(t)
    sa, lcp = _order(t, np.arange(n), n - np.arange(n), max(1, n))
    for height, first, end in tree_scan(lcp.tolist(), [int(t[p - 1]) if p else _SEVERAL for p in sa]):
        if height >= least:
            yield height, sorted(int(p) for p in sa[first:end])


def repeat_groups(pieces: list[bytes], least: int = LENGTH, rows: int = 200_000) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Every maximal repeat of at least ``least`` bytes among the pieces: for each of its occurrences a row of repeat number,
    length, piece and place therein. Repeats lie within repeats, so rows come in batches of about ``rows``."""
    lengths = np.array([len(p) for p in pieces], dtype=np.int64)
    marks = blake2b(digest_size=8)
    parts = []
    for i, p in enumerate(pieces):  # what follows a piece is like nothing else
        own = marks.copy()
        own.update(b"%d" % i)
        parts += [p, own.digest()]
    text = np.frombuffer(b"".join(parts), dtype=np.uint8)
    begin = np.cumsum(lengths + 8) - lengths - 8
    fits = np.maximum(0, lengths - least + 1)
    of = np.repeat(np.arange(len(pieces)), fits)
    inner = np.arange(len(of)) - np.repeat(np.cumsum(fits) - fits, fits)
    starts = begin[of] + inner
    if len(starts) < 2:
        return
    sa, lcp = _order(text, starts, lengths[of] - inner, int(lengths.max()))
    piece = np.searchsorted(begin, sa, side="right") - 1
    place = sa - begin[piece]
    before = np.where(place > 0, text[np.maximum(sa - 1, 0)].astype(np.int64), _SEVERAL)
    joined = lcp >= least
    first = np.flatnonzero(~joined)  # each opens a run of suffixes that share ``least`` bytes
    ends = np.concatenate([first[1:], [len(sa)]])
    low, high = np.minimum.reduceat(before, first), np.maximum.reduceat(before, first)
    found: list[tuple[int, int, int]] = []
    for i, j in zip(*(x[(ends - first > 1) & ((low != high) | (low == _SEVERAL))].tolist() for x in (first, ends))):
        run = lcp[i:j].tolist()
        run[0] = 0
        found += [(height, i + a, i + b) for height, a, b in tree_scan(run, before[i:j].tolist())]
    if not found:
        return
    heights, begins, stops = np.array(found, dtype=np.int64).T
    batch = np.cumsum(stops - begins) // rows
    for height, begin, end in zip(*(np.split(x, np.flatnonzero(np.diff(batch)) + 1) for x in (heights, begins, stops))):
        many = end - begin
        number = np.repeat(np.arange(len(many)), many)
        at = np.arange(len(number)) - np.repeat(np.cumsum(many) - many - begin, many)
        yield number, height[number], piece[at], place[at]


def _merged(doc: np.ndarray, start: np.ndarray, end: np.ndarray) -> pa.RecordBatch:
    """Marks of each document joined where they touch."""
    order = np.lexsort((start, doc))
    doc, start, end = doc[order], start[order], end[order]
    if len(doc):
        key = np.searchsorted(np.unique(doc), doc) * (1 << 40)
        high = np.maximum.accumulate(key + end)
        new = np.concatenate([[True], (key[1:] + start[1:]) > high[:-1]])
        first = np.flatnonzero(new)
        last = np.concatenate([first[1:], [len(doc)]]) - 1
        doc, start, end = doc[first], start[first], high[last] - key[last]
    return pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(start, pa.int64()), pa.array(end, pa.int64())], names=["doc_id", "start", "end"])


def _surroundings(raw: np.ndarray, classes: np.ndarray) -> tuple[np.ndarray, ...]:
    """Keys, starts, ends and hashes of what surrounds the repeated anchors of a text. A hot anchor has a key for each side
    of it: a string of LENGTH bytes around it holds the (LENGTH - GRAM) / 2 bytes on one side or on the other."""
    at, h = anchors(raw)
    order = np.argsort(h, kind="stable")
    at, h = at[order], h[order]
    at, h, classes = at[classes > 0], h[classes > 0], classes[classes > 0]
    n, half = len(raw), (LENGTH - GRAM) // 2
    powers = np.cumprod(np.concatenate([np.ones(1, dtype=np.uint64), np.full(n, _BASE)]))
    inverse = np.uint64(pow(int(_BASE), -1, 1 << 64))
    down = np.cumprod(np.concatenate([np.ones(1, dtype=np.uint64), np.full(n - 1, inverse)]))
    sums = np.concatenate([np.zeros(1, dtype=np.uint64), np.cumsum(_LETTERS[raw] * down)])

    def between(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        x = (sums[b] - sums[a]) * powers[a]
        return (x ^ x >> np.uint64(32)) * _BASE

    hot = classes >= HOT
    keys, places = [h[~hot]], [at[~hot]]
    if hot.any():
        for shift in (-half, GRAM):
            p = at[hot] + shift
            inside = (p >= 0) & (p + half <= n)
            keys.append(h[hot][inside] ^ between(p[inside], p[inside] + half) * np.uint64(3 if shift < 0 else 5))
            places.append(at[hot][inside])
    key, at = np.concatenate(keys), np.concatenate(places)
    start, end = np.maximum(0, at - (LENGTH - GRAM)), np.minimum(n, at + LENGTH)
    return key, start, end, between(start, end) ^ (at - start).astype(np.uint64)


def _send(docs: DataFrame, buckets: int) -> DataFrame:
    """Packed surroundings by bucket (bucket -1: marks known already) of doc_id, text, classes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in sliced(batches, CHUNK_BYTES // 4):
            ids = np.concatenate([b.column("doc_id").to_numpy() for b in group])
            texts = [t.encode("utf-8", "replace") for b in group for t in b.column("text").to_pylist()]
            classes = [c for b in group for c in b.column("classes").to_pylist()]
            parts, docs_at = [], []
            for i in np.argsort(ids, kind="stable"):
                parts.append(_surroundings(np.frombuffer(texts[i], dtype=np.uint8), np.frombuffer(classes[i], dtype=np.uint8)))
                docs_at.append(np.full(len(parts[-1][0]), i))
            key, start, end, whole = (np.concatenate(c) for c in zip(*parts))
            doc = np.concatenate(docs_at)
            # of surroundings that are equal as a whole, the first of this chunk is sent and the others are marked
            order = np.lexsort((start, ids[doc], whole, key))
            again = np.zeros(len(key), dtype=bool)
            again[order[1:]] = (key[order[1:]] == key[order[:-1]]) & (whole[order[1:]] == whole[order[:-1]])
            rows = [(-1, (ids[doc[again]].tobytes() + start[again].tobytes() + end[again].tobytes()))] if again.any() else []
            own = np.flatnonzero(~again)
            own = own[np.argsort(key[own], kind="stable")]
            cuts = np.searchsorted(bucket_of(key[own], buckets), np.arange(buckets + 1))
            for b in range(buckets):
                x = own[cuts[b] : cuts[b + 1]]
                if len(x):
                    body = b"".join(texts[d][p:q] for d, p, q in zip(doc[x].tolist(), start[x].tolist(), end[x].tolist()))
                    numbers = key[x].tobytes() + whole[x].tobytes() + ids[doc[x]].tobytes() + start[x].tobytes() + end[x].tobytes()
                    rows.append((b, len(x).to_bytes(8, "big") + zstandard.compress(numbers + body, 3)))
            for at in range(0, len(rows), 64):
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[at : at + 64]), (pa.int32(), pa.binary()))], names=["bucket", "payload"])

    return docs.select("doc_id", "text", "classes").mapInArrow(run, SENT)


#: Bytes that one suffix array takes, but for an anchor that alone has more.
BLOCK = 1 << 18


def _mark(table: pa.Table) -> pa.Table:
    """Marks of a bucket: every occurrence of a repeat but the first."""
    columns: list[list[np.ndarray]] = [[] for _ in range(5)]
    pieces: list[bytes] = []
    for payload in (p.as_py() for p in table.column("payload")):
        n, raw = int.from_bytes(payload[:8], "big"), zstandard.decompress(payload[8:])
        own = [np.frombuffer(raw, dtype=np.uint64 if j < 2 else np.int64, count=n, offset=8 * n * j) for j in range(5)]
        for c, x in zip(columns, own):
            c.append(x)
        ends = 40 * n + np.cumsum(own[4] - own[3])
        pieces += [raw[e - k : e] for e, k in zip(ends.tolist(), (own[4] - own[3]).tolist())]
    key, whole, doc, start, end = (np.concatenate(c) for c in columns)
    del columns, table
    pa.default_memory_pool().release_unused()
    order = np.lexsort((start, doc, whole, key))
    key, whole, doc, start, end = key[order], whole[order], doc[order], start[order], end[order]
    same_key = np.concatenate([[False], key[1:] == key[:-1]])
    again = same_key & np.concatenate([[False], whole[1:] == whole[:-1]])
    marks = [(doc[again], start[again], end[again])]
    first = np.flatnonzero(~again)  # the first of each whole; several wholes of one key are held against each other
    alone = np.ones(len(first), dtype=bool)
    same = key[first[1:]] == key[first[:-1]]
    alone[1:] &= ~same
    alone[:-1] &= ~same
    first = first[~alone]
    sizes = np.cumsum(end[first] - start[first])
    at = 0
    while at < len(first):
        to = int(np.searchsorted(sizes, (sizes[at - 1] if at else 0) + BLOCK, side="right"))
        while to > at and to < len(first) and key[first[to]] == key[first[to - 1]]:
            to -= 1  # an anchor's surroundings stay together
        if to == at:
            to = int(np.searchsorted(key[first], key[first[at]], side="right"))
        own = first[at:to]
        at = to
        for number, height, piece, place in repeat_groups([pieces[order[i]] for i in own]):
            d, p = doc[own[piece]], start[own[piece]] + place
            by = np.lexsort((p, d, number))
            opens = np.concatenate([[True], np.diff(number[by]) != 0])
            head = by[np.maximum.accumulate(np.where(opens, np.arange(len(by)), 0))]
            later = by[(d[by] != d[head]) | (p[by] != p[head])]  # one place can lie in several surroundings
            joined = _merged(d[later], p[later], p[later] + height[later])
            marks.append(tuple(c.to_numpy() for c in joined.columns))
    return pa.Table.from_batches([_merged(*(np.concatenate(c) for c in zip(*marks)))])


def _known(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for payload in batch.column("payload").to_pylist():
            yield _merged(*np.frombuffer(payload, dtype=np.int64).reshape(3, -1))


SCHEMA = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


def _cut(text: str, starts: list[int], ends: list[int]) -> tuple[bytes, int, int, int]:
    """What is left, bytes, bytes removed, spans removed; marks joined where they overlap or touch."""
    raw = text.encode("utf-8", "replace")
    kept, at, spans, last = [], 0, 0, -1
    for a, b in sorted(zip(starts, ends)):
        if a > last:
            kept.append(raw[at:a])
            spans += 1
        at = last = max(at, b)
    left = b"".join(kept) + raw[at:]
    return left, len(raw), len(raw) - len(left), spans


def repeated_spans(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Marks (doc_id, start, end) of repeated bytes in texts that are the first of their kind, and the ids of those that aren't."""
    spark = docs.sparkSession
    small_batches(spark)
    with dropping() as keep:
        known = stage(occurring(docs, _hashed, lambda n, c: bool(c.any())), "anchored")
        long = docs.where(F.octet_length("text") >= LENGTH)
        kinds = known.groupBy("digest").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last"))
        several = stage(kinds.where("first <> last").drop("last"), "several")
        copies = known.where("n > 0").join(several, "digest").where("doc_id <> first").select("doc_id").distinct()
        copies = keep(stage(copies, "copies"))
        own = known.where("classes is not null").dropDuplicates(["doc_id"]).join(copies, "doc_id", "left_anti").select("doc_id", "classes")
        own = stage(own, "own")
        ids = own.select("doc_id")
        chosen = semi(long, ids, ids.count()).dropDuplicates(["doc_id"]).join(own.hint("merge"), "doc_id")
        buckets = 8 * int(spark.conf.get("spark.sql.shuffle.partitions"))
        sent = stage(_send(chosen, buckets), "surroundings")
        found = sent.where("bucket >= 0").groupBy("bucket").applyInArrow(_mark, MARKS)
        return keep(stage(found.unionByName(sent.where("bucket < 0").mapInArrow(_known, MARKS)), "marks")), copies


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", kept: bool = False) -> DataFrame:
    """Bytes, bytes and spans removed and the digest of what is left of every document; with kept, what is left itself."""
    source = id_text(docs, id_col, text_col)
    with dropping() as keep:
        marks, copies = repeated_spans(source)
        keep(copies)
        by_doc = keep(stage(marks.groupBy("doc_id").agg(F.collect_list("start").alias("starts"), F.collect_list("end").alias("ends")), "by-doc"))
    n = by_doc.count()

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = [_cut(*row) for row in zip(*(batch.column(c).to_pylist() for c in ("text", "starts", "ends")))]
            columns = [batch.column("doc_id"), *(pa.array([m[j] for m in made], pa.int64()) for j in (1, 2, 3)), pa.array([hashlib.sha256(m[0]).hexdigest() for m in made], pa.string())]
            yield pa.RecordBatch.from_arrays(columns + ([pa.array([m[0] for m in made], pa.binary())] if kept else []), names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"] + ["kept"] * kept)

    schema = SCHEMA + (", kept binary" if kept else "")
    ids = by_doc.select("doc_id")
    marked = semi(source, ids, n).join(by_doc.hint("merge"), "doc_id").mapInArrow(cut, schema)
    size = F.coalesce(F.octet_length("text"), F.lit(0)).cast("long")
    rest = source.join(F.broadcast(ids) if n <= BROADCAST_ROWS else ids, "doc_id", "left_anti")
    m = copies.count()
    rest = rest.join((F.broadcast(copies) if m <= BROADCAST_ROWS else copies).withColumn("_copy", F.lit(True)), "doc_id", "left")
    text = F.when(F.col("_copy"), F.lit("")).otherwise(F.coalesce("text", F.lit("")))
    rest = rest.select("doc_id", size.alias("n_bytes"), F.when(F.col("_copy"), size).otherwise(0).alias("n_removed"), F.when(F.col("_copy"), 1).otherwise(0).cast("long").alias("n_spans"), F.sha2(text.cast("binary"), 256).alias("kept_sha256"), *([text.cast("binary").alias("kept")] if kept else []))
    return marked.unionByName(rest)
