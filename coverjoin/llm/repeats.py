"""Which hashes of a document occur elsewhere: one shuffle of four bytes a hash, and an answer to every document.

Documents are taken in chunks of bounded bytes. A chunk sends each range of hashes to its bucket as one packed row; the
bucket counts; the answers come back by chunk, one byte a hash. A key that very many documents hold is one number in a
chunk's row each time, so rows are even whatever the skew. Chunks are named by their content: a task that runs again
names them alike. Copies (equal digests) in a chunk are sent once.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import sliced, small_batches

CHUNK_BYTES = 16 << 20
PACKED = "chunk binary, bucket int, counts binary, payload binary"
#: Of a text: its digest (equal digests are copies) and its hashes in ascending order.
Hasher = Callable[[bytes], tuple[bytes, np.ndarray]]
DOC_SCHEMA = "doc_id long, n long, digest binary, classes binary"


def bucket_of(h: np.ndarray, buckets: int) -> np.ndarray:
    """Ranges of hashes, in ascending order."""
    return ((h >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)


def class_of(counts: np.ndarray) -> np.ndarray:
    """0: occurs once; else rising with the logarithm of the count."""
    return np.where(counts < 2, 0, np.minimum(255, 1 + np.floor(4 * np.log2(np.maximum(counts, 1))))).astype(np.uint8)


def _packed(rows: list[tuple]) -> pa.RecordBatch:
    types = (pa.binary(), pa.int32(), pa.binary(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types)], names=["chunk", "bucket", "counts", "payload"])


def occurring(docs: DataFrame, hasher: Hasher, keep: Callable[[int, np.ndarray], bool]) -> DataFrame:
    """doc_id, number of hashes, digest, and where keep(n, classes) holds the class of each hash in ascending order.

    docs has doc_id and text. Of copies in a chunk only the one of least doc_id gets classes. Rows whose text is null or
    has no hashes have n = 0.
    """
    spark = docs.sparkSession
    small_batches(spark)
    buckets = 2 * int(spark.conf.get("spark.sql.shuffle.partitions"))

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in sliced(batches, CHUNK_BYTES):
            ids = np.concatenate([b.column("doc_id").fill_null(-(1 << 63)).to_numpy(zero_copy_only=False) for b in group])
            texts = [t for b in group for t in b.column("text").to_pylist()]
            order = np.argsort(ids, kind="stable")
            ids, seen = ids[order], set()
            digests, sizes, sent, hashes = [], [], [], []
            for i, o in enumerate(order):
                digest, h = hasher((texts[o] or "").encode("utf-8", "replace"))
                digests.append(digest)
                sizes.append(len(h))
                if len(h) and digest not in seen:
                    seen.add(digest)
                    sent.append(i)
                    hashes.append(h)
            lengths = np.array([len(h) for h in hashes], dtype=np.int64)
            flat = np.concatenate(hashes) if hashes else np.zeros(0, dtype=np.uint64)
            chunk = blake2b(ids.tobytes() + b"".join(digests), digest_size=16).digest()
            of, to = np.repeat(np.arange(len(hashes)), lengths), bucket_of(flat, buckets).astype(np.int64)
            place = np.argsort(to, kind="stable")
            cuts = np.searchsorted(to[place], np.arange(buckets + 1))
            rows = [(chunk, -1 - int.from_bytes(chunk[:4], "big") % buckets, ids.tobytes() + np.array(sizes, dtype=np.int64).tobytes(), zlib.compress(np.array(sent, dtype=np.int32).tobytes() + b"".join(digests), 1))]
            for b in range(buckets):
                own = place[cuts[b] : cuts[b + 1]]
                if len(own):
                    counts = np.bincount(of[own], minlength=len(hashes)).astype(np.uint32)
                    rows.append((chunk, b, zlib.compress(counts.tobytes(), 1), flat[own].astype(np.uint32).tobytes()))
            for at in range(0, len(rows), 64):
                yield _packed(rows[at : at + 64])
        pa.default_memory_pool().release_unused()  # the worker lives on, beside other tasks

    def count(table: pa.Table) -> pa.Table:
        if table.column("bucket")[0].as_py() < 0:
            return table
        payloads = table.column("payload").to_pylist()
        sizes = [len(p) // 4 for p in payloads]
        _, inverse, counts = np.unique(np.frombuffer(b"".join(payloads), dtype=np.uint32), return_inverse=True, return_counts=True)
        answer = class_of(counts)[inverse]
        parts = np.split(answer, np.cumsum(sizes)[:-1])
        return table.set_column(3, "payload", pa.array([zlib.compress(p.tobytes(), 1) for p in parts], pa.binary()))

    def gather(table: pa.Table) -> pa.Table:
        rows = sorted(zip(table.column("bucket").to_pylist(), table.column("counts").to_pylist(), table.column("payload").to_pylist()), key=lambda r: r[0])
        _, head, tail = rows[0]
        n = len(head) // 16
        ids, sizes = np.frombuffer(head, dtype=np.int64).reshape(2, n)
        tail = zlib.decompress(tail)
        width = 16
        sent = np.frombuffer(tail[: len(tail) - width * n], dtype=np.int32)
        digests = [tail[len(tail) - width * (n - i) : len(tail) - width * (n - i - 1)] for i in range(n)]
        classes: list[bytes | None] = [None] * n
        if len(rows) > 1:
            of = np.concatenate([np.repeat(np.arange(len(sent)), np.frombuffer(zlib.decompress(c), dtype=np.uint32)) for _, c, _ in rows[1:]])
            got = np.concatenate([np.frombuffer(zlib.decompress(p), dtype=np.uint8) for _, _, p in rows[1:]])
            got = got[np.argsort(of, kind="stable")]
            ends = np.cumsum(sizes[sent])
            for i, end in zip(sent, ends):
                own = got[end - sizes[i] : end]
                if keep(int(sizes[i]), own):
                    classes[i] = own.tobytes()
        return pa.table([pa.array(ids, pa.int64()), pa.array(sizes, pa.int64()), pa.array(digests, pa.binary()), pa.array(classes, pa.binary())], names=["doc_id", "n", "digest", "classes"])

    return docs.mapInArrow(send, PACKED).groupBy("bucket").applyInArrow(count, PACKED).groupBy("chunk").applyInArrow(gather, DOC_SCHEMA)
