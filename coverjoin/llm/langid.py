"""Language identification by cross-parsing entropy.

A text is read as running text: letters in lower case, and one blank wherever other characters stand between them, as UTF-8.
A suffix automaton of labelled text per language yields the longest match from any place; a text is cut into such phrases
one after the other, across words, and the language that needs the fewest phrases wins. Phrases are normalised by the
logarithm of the labelled text's length, since a phrase is a pointer into that text, and by the text's own length.
All languages and many texts are parsed in step: a step follows one byte of each text in each automaton. For that a text is
cut every SEGMENT bytes, which adds one phrase to each language there at most.
Labelled text is a bounded sample (about SAMPLE_DOCS documents a language, of each its first SAMPLE_CHARS characters at most,
taken by a hash of the id, and SAMPLE_BYTES of running text a language); lines that the first automata give to another
language are left out of the second, final ones. There is no bound on the number of languages.
Null, empty and letterless texts are ``und`` with score 0; ties go to the first language by name; texts of any length are
parsed whole; rows are independent; without labelled text every document is ``und``; an empty table gives no rows.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterable, Iterator
from functools import lru_cache
from itertools import accumulate, chain
from math import log2

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import id_text, sliced, small_batches

SAMPLE_DOCS = 120
SAMPLE_CHARS = 250_000
SAMPLE_BYTES = 60_000
SEGMENT = 2048
#: Bytes of texts that are parsed in step.
CHUNK_BYTES = 2 << 20
#: Labelled lines that are parsed in step.
CLEANED = 200
UNKNOWN = "und"
SCHEMA = "doc_id long, lang_pred string, score double, phrases_per_letter double"


class SuffixAutomaton:
    """All substrings of a byte text, as states with arcs; 0 is the state before any byte."""

    def __init__(self, text: bytes):
        self.arcs: list[dict[int, int]] = [{}]
        link, length = [-1], [0]
        last = 0
        for c in text:
            new = len(self.arcs)
            self.arcs.append({})
            length.append(length[last] + 1)
            link.append(0)
            p = last
            while p >= 0 and c not in self.arcs[p]:
                self.arcs[p][c] = new
                p = link[p]
            if p >= 0:
                q = self.arcs[p][c]
                if length[q] == length[p] + 1:
                    link[new] = q
                else:
                    clone = len(self.arcs)
                    self.arcs.append(dict(self.arcs[q]))
                    link.append(link[q])
                    length.append(length[p] + 1)
                    link[q] = link[new] = clone
                    while p >= 0 and self.arcs[p].get(c) == q:
                        self.arcs[p][c] = clone
                        p = link[p]
            last = new

    def phrases(self, text: bytes) -> int:
        """Longest matches, one after the other, that make up a text; a byte never seen is one phrase."""
        arcs, state, n = self.arcs, 0, 0
        for c in text:
            to = arcs[state].get(c)
            if to is None:
                n += state != 0
                to = arcs[0].get(c)
                if to is None:
                    n += 1
                    to = 0
            state = to
        return n + (state != 0)


class ArcTable:
    """The arcs of several automata in three arrays: the arc of a state for a byte lies at the state's base plus the byte,
    where ``of`` names the state. Bases are dealt so that no two arcs meet."""

    def __init__(self, automata: Iterable[SuffixAutomaton]):
        sizes, roots, arcs_of = [], [], []
        for a in automata:  # each goes once its arcs are in arrays: its dictionaries take far more
            roots.append(sum(sizes))
            sizes.append(len(a.arcs))
            counts = np.fromiter(map(len, a.arcs), dtype=np.int32, count=len(a.arcs))
            n = int(counts.sum())
            taken = np.fromiter(chain.from_iterable(a.arcs), dtype=np.uint8, count=n)
            arcs_of.append((counts, taken, np.fromiter(chain.from_iterable(map(dict.values, a.arcs)), dtype=np.int32, count=n) + roots[-1]))
            del a
        self.roots = np.array(roots, dtype=np.int32)
        counts, taken, to = (np.concatenate(x) if arcs_of else np.zeros(0, dtype=np.int32) for x in (zip(*arcs_of) if arcs_of else ((),) * 3))
        del arcs_of
        begin = np.cumsum(counts) - counts
        room = len(to) * 2 + 1024
        self.base = np.zeros(len(counts), dtype=np.int32)
        self.of = np.full(room, -1, dtype=np.int32)
        self.to = np.zeros(room, dtype=np.int32)
        free, at, count = np.ones(room, dtype=bool), 0, 0
        several = np.flatnonzero(counts > 1)
        several = several[np.argsort(-counts[several], kind="stable")]
        for state in several.tolist():
            own = slice(begin[state], begin[state] + counts[state])
            need = taken[own].astype(np.int64)
            if len(need) != count:  # states of as many arcs go on where the last one found room
                at, count = 0, len(need)
            while True:  # a window of bases at a time, the first where all arcs find room
                end = min(at + 512, len(free) - 256)
                if end <= at:
                    free, self.of, self.to = np.concatenate([free, np.ones(room, dtype=bool)]), np.concatenate([self.of, np.full(room, -1, dtype=np.int32)]), np.concatenate([self.to, np.zeros(room, dtype=np.int32)])
                    continue
                fits = free[at + need[0] : end + need[0]].copy()
                for c in need[1:]:
                    fits &= free[at + c : end + c]
                if fits.any():
                    at += int(np.argmax(fits))
                    break
                at = end
            self.base[state] = at
            free[at + need] = False
            self.of[at + need] = state
            self.to[at + need] = to[own]
        single = np.flatnonzero(counts == 1)
        spare = np.flatnonzero(free[256:])[: len(single)] + 256
        self.base[single] = spare - taken[begin[single]]
        self.of[spare] = single
        self.to[spare] = to[begin[single]]

    def from_roots(self) -> np.ndarray:
        """The state after one byte, by automaton and byte; -1 for a byte never seen."""
        slot = self.base[self.roots][:, None] + np.arange(256)
        return np.where(self.of[slot] == self.roots[:, None], self.to[slot], -1).astype(np.int32)


class Parsers:
    """Phrase counts of many texts in all languages at once."""

    def __init__(self, table: ArcTable):
        self.table, self.first = table, table.from_roots()

    def phrases(self, data: np.ndarray, begin: np.ndarray, length: np.ndarray) -> np.ndarray:
        """Phrases by language and piece; pieces are cut out of data."""
        base, of, to, first, roots = self.table.base, self.table.of, self.table.to, self.first, self.table.roots[:, None]
        order = np.argsort(-length, kind="stable")
        begin, length = begin[order], length[order]
        n = len(begin)
        state = np.repeat(roots, n, axis=1)
        count = np.zeros((len(roots), n), dtype=np.int32)
        live = np.searchsorted(-length, -np.arange(length[0] if n else 0), side="left")  # pieces longer than each step
        for t, m in enumerate(live.tolist()):
            c = data[begin[:m] + t]
            now = state[:, :m]
            slot = base[now] + c
            ended = of[slot] != now
            again = first[:, c]
            unseen = again < 0
            if unseen.any():
                again = np.where(unseen, roots, again)
                count[:, :m] += ended & unseen & (now != roots)  # the phrase before it, and the byte itself
            state[:, :m] = np.where(ended, again, to[slot])
            count[:, :m] += ended
        count += state != roots
        out = np.empty_like(count)
        out[:, order] = count
        return out


@lru_cache(maxsize=1)
def _letters() -> np.ndarray:
    """Which code points are letters."""
    return np.fromiter((chr(i).isalpha() for i in range(0x110000)), dtype=bool, count=0x110000)


def running(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Running text of all texts as bytes, where each one's begins and ends (one place more than texts), and their letters."""
    lowered = [(t or "").lower() for t in texts]
    cuts = np.cumsum([0, *map(len, lowered)])
    points = np.frombuffer("".join(lowered).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    letter = _letters()[points]
    after = np.concatenate([[False], letter[:-1]]) if len(letter) else letter
    after[cuts[:-1][cuts[:-1] < len(after)]] = False
    keep = letter | after
    width = 1 + (points >= 0x80).astype(np.int8) + (points >= 0x800) + (points >= 0x10000)
    width = np.where(letter, width, 1) * keep
    points = np.where(letter, points, 32)[keep]
    data = points.astype("<u4").tobytes().decode("utf-32-le", "surrogatepass").encode("utf-8", "surrogatepass")
    total = lambda x: np.concatenate([[0], np.cumsum(x, dtype=np.int64)])[cuts]
    return np.frombuffer(data, dtype=np.uint8), total(width), np.diff(total(letter))


class CrossParser:
    def __init__(self, samples: dict[str, list[str]], clean: bool = True):
        self.languages = sorted(samples)
        self._learn(samples)
        if clean and len(self.languages) > 1:
            kept = {}
            for k, texts in samples.items():
                lines = list(dict.fromkeys(line for t in texts for line in t.split("\n")))
                made = chain.from_iterable(self.predict_all(lines[i : i + CLEANED]) for i in range(0, len(lines), CLEANED))
                kept[k] = [line for line, of in zip(lines, made) if of[0] == k] or texts
            self._learn(kept)

    def _learn(self, samples: dict[str, list[str]]) -> None:
        texts = []
        for k in self.languages:
            lines = list(dict.fromkeys(line for t in samples[k] for line in t.split("\n")))
            ends = list(accumulate(len(line) + 1 for line in lines))
            n, text = 0, b""
            while n < len(lines) and len(text) < SAMPLE_BYTES:  # twice as much of the lines, until that is enough
                n = max(n + 1, bisect_left(ends, 2 * max(SAMPLE_BYTES, ends[n - 1] if n else 0)))
                text = running([" ".join(lines[:n])])[0][:SAMPLE_BYTES].tobytes()
            texts.append(text)
        self.weights = np.array([log2(2 + len(t)) for t in texts])
        self.parsers = Parsers(ArcTable(map(SuffixAutomaton, texts)))

    def predict_all(self, texts: list[str | None]) -> list[tuple[str, float, float | None]]:
        """For each text its language, score (how far ahead of the next, 0 to 1) and phrases a letter."""
        data, cuts, letters = running(texts)
        if not self.languages or not len(data):
            return [(UNKNOWN, 0.0, None)] * len(texts)
        size = np.diff(cuts)
        pieces = -(-size // SEGMENT)
        of = np.repeat(np.arange(len(texts)), pieces)
        nth = np.arange(len(of)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        begin = cuts[:-1][of] + nth * SEGMENT
        counts = self.parsers.phrases(data, begin, np.minimum(SEGMENT, cuts[1:][of] - begin))
        each = np.stack([np.bincount(of, weights=row, minlength=len(texts)) for row in counts])
        cost = each * self.weights[:, None]
        best = np.argmin(cost, axis=0)  # the first by name of equal ones
        at = np.arange(len(texts))
        if len(self.languages) > 1:
            two = np.partition(cost, 1, axis=0)
            ahead = 1 - two[0] / np.maximum(two[1], 1e-300)
        else:
            ahead = np.ones(len(texts))
        per = each[best, at] / np.maximum(letters, 1)
        return [(self.languages[b], float(a), float(p)) if n else (UNKNOWN, 0.0, None) for b, a, p, n in zip(best.tolist(), ahead.tolist(), per.tolist(), letters.tolist())]

    def predict(self, text: str | None) -> tuple[str, float, float | None]:
        return self.predict_all([text])[0]


def held_out(id_col: str = "doc_id") -> Column:
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 == 2


def sample(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> dict[str, list[str]]:
    """A bounded sample of labelled texts that aren't held out: about SAMPLE_DOCS documents a language."""
    rows = docs.select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text"), F.xxhash64(F.col(id_col)).alias("h"), (~held_out(id_col)).alias("known")).where("known and lang is not null and text is not null")
    counts = rows.groupBy("lang").count().collect()
    wanted = docs.sparkSession.createDataFrame([(r["lang"], min(1.0, SAMPLE_DOCS / r["count"])) for r in counts], "lang string, share double")
    chosen = rows.join(F.broadcast(wanted), "lang").where(F.pmod("h", F.lit(1 << 30)) < F.col("share") * (1 << 30))
    out: dict[str, list[str]] = {}
    for r in chosen.select("lang", F.substring("text", 1, SAMPLE_CHARS).alias("text"), "h").collect():
        out.setdefault(r["lang"], []).append((r["h"], r["text"]))
    return {k: [t for _, t in sorted(v)[: 2 * SAMPLE_DOCS]] for k, v in out.items()}


def _predictions(batches: Iterator[pa.RecordBatch], shipped, text_col: str) -> Iterator[tuple[pa.RecordBatch, list[tuple]]]:
    parser = shipped.value
    for group in sliced(batches, CHUNK_BYTES, text_col):
        for batch in pa.Table.from_batches(group).combine_chunks().to_batches():
            yield batch, parser.predict_all(batch.column(text_col).to_pylist())
    pa.default_memory_pool().release_unused()  # the worker lives on, beside other tasks


def predict_documents(docs: DataFrame, samples: dict[str, list[str]], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    small_batches(docs.sparkSession)
    shipped = docs.sparkSession.sparkContext.broadcast(CrossParser(samples))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, made in _predictions(batches, shipped, "text"):
            columns = zip(*made) if made else ((), (), ())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id")] + [pa.array(c, t) for c, t in zip(columns, (pa.string(), pa.float64(), pa.float64()))], names=["doc_id", "lang_pred", "score", "phrases_per_letter"])

    return id_text(docs, id_col, text_col).mapInArrow(run, SCHEMA)


def keep_identified(docs: DataFrame, samples: dict[str, list[str]], text_col: str = "text") -> DataFrame:
    """The documents that have a language, all columns as they are; nothing is shuffled."""
    small_batches(docs.sparkSession)
    shipped = docs.sparkSession.sparkContext.broadcast(CrossParser(samples))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, made in _predictions(batches, shipped, text_col):
            yield batch.filter(pa.array([m[0] != UNKNOWN for m in made], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def identify(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """Learn from the labelled part and predict every document; says which documents were held out."""
    out = predict_documents(docs, sample(docs, id_col, text_col, lang_col), id_col, text_col)
    return out.select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "lang_pred", "score", "phrases_per_letter")
