"""BPE encoding and decoding with a segment tree over the ranks of adjacent pairs.

The root of the tree is the leftmost pair of lowest rank; a merge changes three leaves, each in logarithmic time, until no
pair can merge. The distinct words of a batch are merged in step, a tree each, with trees of one size in one array; longer
words have a tree of their own. Encoded blanks-free chunks are kept in a table of bounded size, as words come again.
A null text counts as empty and encodes to no ids; texts of any length go through whole; rows are independent, so
repeated rows and ids give repeated results, and an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import json
import re
import unicodedata
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from tokenizers import Tokenizer

from .common import id_text, sliced, small_batches

#: Chunks that a worker remembers beyond those of its batch; bytes of texts in a batch, but for a longer text.
REMEMBERED = 200_000
BATCH_BYTES = 4 << 20
#: Bytes of the longest words that are merged in step.
IN_STEP = 62
SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, n_bytes long"
_BLANKS = r"\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
_SPLIT = regex.compile(f"[^{_BLANKS}]+")
_CONTROL = regex.compile("[\x1c-\x1f]")  # blanks to str.split, not to the tokenizer


def byte_letters() -> list[str]:
    """The letter that stands for each byte: itself where it prints, else the next free one from 256 on."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b if b in shown else next(spare)) for b in range(256)]


#: A leaf without a pair that can merge.
NONE = 1 << 62


class PairTree:
    """Minimum over leaves, each rank * width + place, kept as an implicit binary tree with its root at 1."""

    __slots__ = ("base", "node")

    def __init__(self, leaves: list[int]):
        n = len(leaves)
        self.base = base = 1 << (n - 1).bit_length()
        self.node = node = [NONE] * base + leaves + [NONE] * (base - n)
        for i in range(base - 1, 0, -1):
            a, b = node[2 * i], node[2 * i + 1]
            node[i] = a if a < b else b

    def put(self, leaf: int, value: int) -> None:
        node, i = self.node, leaf + self.base
        if node[i] == value:
            return
        node[i] = value
        while i > 1:
            other = node[i ^ 1]
            if other < value:
                value = other
            i >>= 1
            if node[i] == value:
                break
            node[i] = value


class PairRanks:
    """Ranks of many pairs of ids at once: an open hash table with a rank for each pair that merges."""

    MIX = np.uint64(0x9E3779B97F4A7C15)

    def __init__(self, pairs: dict[int, int]):
        self.bits = max(4, (4 * len(pairs) + 1).bit_length())
        self.shift = np.uint64(64 - self.bits)
        size = 1 << self.bits
        self.key = np.full(size, -1, dtype=np.int64)
        self.rank = np.full(size, -1, dtype=np.int32)
        keys = np.fromiter(pairs, dtype=np.int64, count=len(pairs))
        for key, rank, at in zip(keys.tolist(), pairs.values(), self._home(keys).tolist()):
            while self.key[at] >= 0:
                at = (at + 1) % size
            self.key[at], self.rank[at] = key, rank

    def _home(self, key: np.ndarray) -> np.ndarray:
        return ((key.astype(np.uint64) * self.MIX) >> self.shift).astype(np.int64)

    def of(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Ranks; -1 for pairs that don't merge and for ids below 0."""
        key = left.astype(np.int64) << 20 | right
        at = self._home(key)
        held = self.key[at]
        out = np.where(held == key, self.rank[at], -1)
        left_over = np.flatnonzero((held != key) & (held >= 0))
        while len(left_over):
            at[left_over] = (at[left_over] + 1) & (len(self.key) - 1)
            held = self.key[at[left_over]]
            hit = held == key[left_over]
            out[left_over[hit]] = self.rank[at[left_over[hit]]]
            left_over = left_over[~hit & (held >= 0)]
        return out


class PairForest:
    """Pair trees of many words in one array, a row each, merged in step. Leaf p of a row is the pair that starts at its
    symbol p; the last leaf stands for places before the first and after the last symbol, and never merges."""

    NONE = np.int32((1 << 31) - 1)

    def __init__(self, symbols: np.ndarray, ranks: PairRanks):
        n, self.width = symbols.shape
        self.ids, self.ranks = symbols, ranks
        end = self.width - 1
        place = np.arange(self.width, dtype=np.int32)
        self.after = np.repeat(np.minimum(place + 1, end)[None], n, axis=0)
        last = (symbols >= 0).sum(axis=1) - 1
        self.after[np.arange(n), last] = end
        self.before = np.repeat(np.where(place > 0, place - 1, end)[None], n, axis=0)
        self.node = np.full((n, 2 * self.width), self.NONE, dtype=np.int32)
        self.node[:, self.width : -1] = self._leaves(ranks.of(symbols[:, :-1].ravel(), symbols[:, 1:].ravel()).reshape(n, -1), place[:-1])
        for i in range(self.width - 1, 0, -1):
            np.minimum(self.node[:, 2 * i], self.node[:, 2 * i + 1], out=self.node[:, i])

    def _leaves(self, rank: np.ndarray, place: np.ndarray) -> np.ndarray:
        return np.where(rank < 0, self.NONE, rank * self.width + place).astype(np.int32)

    def merge(self, made: np.ndarray) -> None:
        """Merge in all rows until no row's root has a pair."""
        node, ids, after, before, end = self.node, self.ids, self.after, self.before, self.width - 1
        rows = np.flatnonzero(node[:, 1] != self.NONE)
        while len(rows):
            rank, i = np.divmod(node[rows, 1], np.int32(self.width))
            j = after[rows, i]
            k, h = after[rows, j], before[rows, i]
            new = made[rank]
            ids[rows, i], ids[rows, j] = new, -1
            after[rows, i], before[rows, k] = k, i
            leaf = np.stack([i, h, j])
            value = np.full(leaf.shape, self.NONE, dtype=np.int32)
            value[0] = self._leaves(self.ranks.of(new, ids[rows, k]), i)
            value[1] = np.where(h == end, self.NONE, self._leaves(self.ranks.of(ids[rows, h], new), h))
            at = leaf + self.width
            node[rows, at] = value
            while at[0, 0] > 1:
                at >>= 1
                node[rows, at] = np.minimum(node[rows, 2 * at], node[rows, 2 * at + 1])
            rows = rows[node[rows, 1] != self.NONE]


@lru_cache(maxsize=1)
def _newer_letters() -> re.Pattern:
    """Code points without a meaning in this Python's Unicode; later versions may make letters of them."""
    free = [c for c in range(0x110000) if unicodedata.category(chr(c)) == "Cn"]
    cuts = [0] + [i for i in range(1, len(free)) if free[i] != free[i - 1] + 1] + [len(free)]
    return re.compile("[" + "".join(f"\\U{free[a]:08x}-\\U{free[b - 1]:08x}" for a, b in zip(cuts, cuts[1:])) + "]")


def _is_newer(text: str) -> bool:
    if text.isascii():
        return False
    try:  # as most texts
        text.encode("latin-1")
        return False
    except UnicodeEncodeError:
        return _newer_letters().search(text) is not None


def _chunks(text: str) -> list[str]:
    """What stands between blanks, normalised."""
    if not text.isascii():
        text = unicodedata.normalize("NFC", text)
    text = text.replace("Σ", "σ").lower()  # letter by letter: no final sigma
    return _SPLIT.findall(text) if _CONTROL.search(text) else text.split()


class Bpe:
    """Encoder and decoder of a tokenizers file of the kind: normalise, split, byte letters, BPE with a word end."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.end = model["end_of_word_suffix"] or ""
        self.vocab: dict[str, int] = model["vocab"]
        self.names = {i: t for t, i in self.vocab.items()}
        self.pairs = {self.vocab[a] << 20 | self.vocab[b]: rank for rank, (a, b) in enumerate(model["merges"])}
        self.made = [self.vocab[a + b] for a, b in model["merges"]]
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.names |= {i: t for t, i in self.added.items()}
        self.added_split = regex.compile("(" + "|".join(map(regex.escape, self.added)) + ")")
        pattern = next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        self.words = regex.compile(pattern.replace(r"\s", _BLANKS))
        self.first = [self.vocab[x] for x in byte_letters()]
        self.last = [self.vocab[x + self.end] for x in byte_letters()]
        self.byte_of = {x: b for b, x in enumerate(byte_letters())}
        self.library = Tokenizer.from_file(path)
        self.ranks, self.results = PairRanks(self.pairs), np.array(self.made, dtype=np.int32)
        self.first_of, self.last_of = np.array(self.first, dtype=np.int32), np.array(self.last, dtype=np.int32)
        self.written = {i: str(i) for i in self.names}
        self.ids_of: dict[str, str] = {}
        self.tokens_of: dict[str, str] = {}

    def merge(self, raw: bytes) -> list[int]:
        """The ids of one word's bytes."""
        ids = [self.first[x] for x in raw]
        ids[-1] = self.last[raw[-1]]
        n = len(ids)
        if n == 1:
            return ids
        rank_of = self.pairs.get
        leaves = []
        for i in range(n - 1):
            r = rank_of(ids[i] << 20 | ids[i + 1])
            leaves.append(NONE if r is None else r * n + i)
        tree = PairTree(leaves)
        node, put = tree.node, tree.put
        after, before = [*range(1, n + 1)], [*range(-1, n - 1)]
        while (least := node[1]) != NONE:
            rank, i = divmod(least, n)
            j = after[i]
            ids[i] = new = self.made[rank]
            ids[j] = -1
            k = after[i] = after[j]
            if j < n - 1:
                put(j, NONE)
            r = None
            if k < n:
                before[k] = i
                r = rank_of(new << 20 | ids[k])
            put(i, NONE if r is None else r * n + i)
            h = before[i]
            if h >= 0:
                r = rank_of(ids[h] << 20 | new)
                put(h, NONE if r is None else r * n + h)
        return [x for x in ids if x >= 0]

    def spell(self, words: list[str]) -> tuple[dict[str, str], dict[str, str]]:
        """Ids and tokens of many words, each joined by spaces; words of about the same length are merged in step."""
        raws = [w.encode() for w in words]
        sizes = np.fromiter(map(len, raws), dtype=np.int64, count=len(raws))
        ids, tokens = {}, {}

        def put(own: list[int], flat: list[int], ends: list[int]) -> None:
            written, named = list(map(self.written.__getitem__, flat)), list(map(self.names.__getitem__, flat))
            for i, a, b in zip(own, [0, *ends], ends):
                w = words[i]
                ids[w], tokens[w] = " ".join(written[a:b]), " ".join(named[a:b])

        for i in np.flatnonzero(sizes > IN_STEP).tolist():
            made = self.merge(raws[i])
            put([i], made, [len(made)])
        low, width = 0, 4
        while low < IN_STEP:  # rows have room for their symbols, and two places more
            high = min(width - 2, IN_STEP)
            own = np.flatnonzero((sizes > low) & (sizes <= high))
            for part in np.split(own, range(20_000, len(own), 20_000)) if len(own) else ():
                n = sizes[part]
                symbols = np.full((len(part), width), -1, dtype=np.int32)
                raw = np.frombuffer(b"".join([raws[i] for i in part.tolist()]), dtype=np.uint8)
                symbols[np.arange(width) < n[:, None]] = self.first_of[raw]
                symbols[np.arange(len(part)), n - 1] = self.last_of[raw[np.cumsum(n) - 1]]
                forest = PairForest(symbols, self.ranks)
                forest.merge(self.results)
                left = forest.ids >= 0
                put(part.tolist(), forest.ids[left].tolist(), np.cumsum(left.sum(axis=1)).tolist())
            low, width = high, 2 * width
        return ids, tokens

    def learn(self, chunks: set[str]) -> None:
        """Make sure that the ids and tokens of these blanks-free chunks are known; others may be forgotten."""
        new = chunks.difference(self.ids_of)
        if len(self.ids_of) + len(new) > REMEMBERED:
            old = chunks.difference(new)
            self.ids_of, self.tokens_of = {c: self.ids_of[c] for c in old}, {c: self.tokens_of[c] for c in old}
        split = {c: self.words.findall(c) for c in new if not c.isalpha()}
        ids, tokens = self.spell(list({w for ws in split.values() for w in ws}.union(new.difference(split))))
        for c in new:
            ws = split.get(c)
            if ws is None:
                self.ids_of[c], self.tokens_of[c] = ids[c], tokens[c]
            else:
                self.ids_of[c], self.tokens_of[c] = " ".join([ids[w] for w in ws]), " ".join([tokens[w] for w in ws])

    def forget(self) -> None:
        self.ids_of, self.tokens_of = {}, {}
        pa.default_memory_pool().release_unused()

    def _newer(self, text: str) -> tuple[str, str]:
        """A text with letters that this Python doesn't know: what counts as a letter there, the tokenizer's library says."""
        words = self.library.pre_tokenizer.pre_tokenize_str(self.library.normalizer.normalize_str(text))
        ids = [i for w, _ in words for i in self.merge(bytes(map(self.byte_of.__getitem__, w)))]
        return " ".join(map(str, ids)), self.decode(ids)

    def _special(self, text: str) -> tuple[str, str]:
        """A text with what may be special tokens, which aren't part of any chunk."""
        parts = []
        for i, x in enumerate(self.added_split.split(text)):
            if i % 2:
                parts.append((str(self.added[x]), x))
            elif _is_newer(x):
                parts.append(self._newer(x))
            else:
                self.learn(set(own := _chunks(x)))
                parts.append((" ".join([self.ids_of[c] for c in own]), " ".join([self.tokens_of[c] for c in own])))
        parts = [p for p in parts if p[0]]
        return " ".join([p[0] for p in parts]), " ".join([p[1] for p in parts])

    def encode_all(self, texts: list[str]) -> Iterator[tuple[str, str]]:
        """Ids and tokens of whole texts, each joined by spaces."""
        alone = {i: self._special(t) if "<|" in t else self._newer(t) for i, t in enumerate(texts) if "<|" in t or _is_newer(t)}
        chunks = [[] if i in alone else _chunks(t) for i, t in enumerate(texts)]
        self.learn(set().union(*chunks))
        ids, tokens = self.ids_of.__getitem__, self.tokens_of.__getitem__
        for i, own in enumerate(chunks):
            yield alone.get(i) or (" ".join(map(ids, own)), " ".join(map(tokens, own)))

    def encoded(self, text: str) -> tuple[str, str]:
        return next(self.encode_all([text]))

    def encode(self, text: str) -> list[int]:
        return [int(x) for x in self.encoded(text)[0].split()]

    def decode(self, ids: list[int]) -> str:
        """The file names no decoder, so tokens stand side by side with a space between."""
        return " ".join([self.names[i] for i in ids])


_LOADED: dict[str, Bpe] = {}


def loaded(path: str) -> Bpe:
    """One model for all tasks of a worker."""
    if path not in _LOADED:
        _LOADED[path] = Bpe(path)
    return _LOADED[path]


def encode_documents(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", ids: bool = False) -> DataFrame:
    """A digest of the ids and of the decoded text of each document; with ids, the ids and decoded text themselves."""
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = loaded(vocabulary)
        for batch in (b for group in sliced(batches, BATCH_BYTES) for b in pa.Table.from_batches(group).combine_chunks().to_batches()):
            out: dict[str, list] = {n: [] for n in ("n_tokens", "ids_sha256", "decoded_sha256", "n_bytes") + (("ids", "decoded") if ids else ())}
            for joined, decoded in model.encode_all([t or "" for t in batch.column("text").to_pylist()]):
                raw = decoded.encode()
                out["n_tokens"].append(joined.count(" ") + 1 if joined else 0)
                out["ids_sha256"].append(hashlib.sha256(joined.encode()).hexdigest())
                out["decoded_sha256"].append(hashlib.sha256(raw).hexdigest())
                out["n_bytes"].append(len(raw))
                if ids:
                    out["ids"].append([int(x) for x in joined.split()])
                    out["decoded"].append(decoded)
            types = {"n_tokens": pa.int64(), "n_bytes": pa.int64(), "ids": pa.list_(pa.int32())}
            yield pa.RecordBatch.from_arrays([batch.column("doc_id")] + [pa.array(v, types.get(k, pa.string())) for k, v in out.items()], names=["doc_id", *out])
        model.forget()  # the worker lives on, beside other tasks

    return id_text(docs, id_col, text_col).mapInArrow(run, SCHEMA + (", ids array<int>, decoded string" if ids else ""))
