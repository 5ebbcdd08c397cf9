"""FLAC in columns: a writer of 8-bit mono streams and a decoder of Rice residuals and linear predictors.

Blocks of a batch are coded side by side, one lane a block: a step of the decoder takes one code from every lane, so the
sequential bit stream costs one vector step a sample. Frame checksums (CRC-8 of the header, CRC-16 of the frame) and the
MD5 of the samples are verified. A seek table has every frame, so blocks can be read alone by sample offset.
A null text counts as empty; null ids pass; payloads of any length go through in byte-bounded groups; rows are independent, so
repeated rows give repeated results and equal texts equal streams; other columns aren't read; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import id_text, sliced, small_batches

BLOCK = 1024
RATE = 8000
GROUP = 64
MAX_UNARY = 40
BATCH_BYTES = 4 << 20
#: Fixed values of the format: coefficients of the fixed predictors of order 0 to 4.
FIXED = ((), (1,), (2, -1), (3, -3, 1), (4, -6, 4, -1))
FLIP = bytes(b ^ 128 for b in range(256))


def _crc_table(poly: int, bits: int) -> np.ndarray:
    out = []
    for byte in range(256):
        c = byte << (bits - 8)
        for _ in range(8):
            c = (c << 1 ^ poly if c >> (bits - 1) else c << 1) & ((1 << bits) - 1)
        out.append(c)
    return np.array(out, dtype=np.int64)


CRC8, CRC16 = _crc_table(0x07, 8), _crc_table(0x8005, 16)  # fixed values of the format


def crc8(data: bytes) -> int:
    c = 0
    for b in data:
        c = int(CRC8[c ^ b])
    return c


def crc16_many(buf: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """CRC-16 of many stretches of a buffer at once, longest first so that finished lanes drop off."""
    order = np.argsort(-lengths, kind="stable")
    at, left, crc = starts[order], lengths[order], np.zeros(len(starts), dtype=np.int64)
    live = np.searchsorted(-left, -np.arange(1, int(left[0]) + 1 if len(left) else 1), side="right")
    for i, n in enumerate(live):
        c = crc[:n]
        crc[:n] = (c << 8 & 0xFFFF) ^ CRC16[(c >> 8) ^ buf[at[:n] + i]]
    out = np.empty_like(crc)
    out[order] = crc
    return out


def coded_number(n: int) -> bytes:
    """A frame's number as in UTF-8, up to 36 bits."""
    if n < 128:
        return bytes([n])
    more = next(m for m in range(1, 7) if n >> (5 * m + 6) == 0)
    return bytes([0xFF << (7 - more) & 0xFF | n >> 6 * more, *(0x80 | n >> 6 * j & 0x3F for j in range(more - 1, -1, -1))])


@lru_cache(maxsize=1 << 16)
def frame_header(number: int, n: int) -> bytes:
    """Fixed block size, length in 16 bits, rate from the stream header, mono, 8 bits."""
    head = b"\xff\xf8\x70\x02" + coded_number(number) + struct.pack(">H", n - 1)
    return head + bytes([crc8(head)])


def _zigzag(r: np.ndarray) -> np.ndarray:
    return r << 1 ^ r >> 31


def _plan(x: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """For blocks x (padded) of lengths n: kind (0 constant, 1 verbatim, 2 fixed), order, Rice parameter, folded residuals."""
    rows, width = x.shape
    place = np.arange(width)
    inside = place < n[:, None]
    best, order = None, np.zeros(rows, dtype=np.int64)
    chosen = np.zeros_like(x)
    d = x
    for o in range(5):
        if o:
            d = np.concatenate([np.zeros((rows, 1), dtype=x.dtype), np.diff(d, axis=1)], axis=1)
        cost = np.where(inside & (place >= o), np.abs(d), 0).sum(1) + 8 * o
        better = np.ones(rows, bool) if best is None else cost < best
        best = cost if best is None else np.minimum(best, cost)
        order[better] = o
        chosen[better] = d[better]
    coded = inside & (place >= order[:, None])
    u = np.where(coded, _zigzag(chosen), 0)
    top = u.max(1)
    bits, k = np.full(rows, 1 << 40, dtype=np.int64), np.zeros(rows, dtype=np.int64)
    for p in range(10):
        size = (u >> p).sum(1, dtype=np.int64) + (n - order) * (1 + p)
        better = (size < bits) & (top >> p <= MAX_UNARY)
        bits[better], k[better] = size[better], p
    whole = 10 + 8 * order + bits
    kind = np.where(whole < 8 * n, 2, 1)
    kind[np.where(inside, x, x[:, :1]).min(1) == np.where(inside, x, x[:, :1]).max(1)] = 0
    return kind, order, k, u


def encode(payloads: list[bytes]) -> list[bytes]:
    """A stream for each payload, whose bytes are the samples less 128."""
    sizes = [[min(BLOCK, len(p) - i) for i in range(0, len(p), BLOCK)] for p in payloads]
    flat = np.frombuffer(b"".join(payloads), dtype=np.uint8).astype(np.int32) - 128
    n = np.array([s for doc in sizes for s in doc], dtype=np.int64)
    first = np.cumsum(n) - n
    place = np.arange(int(n.max()))
    x = flat[np.minimum(first[:, None] + place, len(flat) - 1)]
    x[place >= n[:, None]] = 0
    kind, order, k, u = _plan(x, n)
    heads = [frame_header(i, s) for doc in sizes for i, s in enumerate(doc)]
    head = np.array([len(h) for h in heads], dtype=np.int64)
    coded = (place >= order[:, None]) & (place < n[:, None])
    quotient = np.where(coded, u >> k[:, None], 0)
    length = np.where(coded, quotient + 1 + k[:, None], 0)
    rice = length.sum(1)
    body = np.where(kind == 0, 16, np.where(kind == 1, 8 + 8 * n, 8 + 8 * order + 10 + rice))
    size = head + (body + 7) // 8 + 2
    start = np.cumsum(size) - size
    bits = np.zeros(int(size.sum()) * 8, dtype=np.uint8)
    rows = np.nonzero(kind == 2)[0]
    if len(rows):
        begin = (8 * (start + head + 1 + order) + 10)[rows]
        at = begin[:, None] + np.cumsum(length[rows], axis=1) - length[rows]
        mask = coded[rows]
        at, q, v, kk = at[mask], quotient[rows][mask], u[rows][mask], np.broadcast_to(k[rows][:, None], mask.shape)[mask]
        stop = at + q
        bits[stop] = 1
        for j in range(int(k[rows].max())):
            on = kk > j
            bits[(stop + kk - j)[on]] = (v >> j & 1)[on]
        for j in range(4):  # method 00 and partition order 0000 stay zero; then the parameter
            bits[begin - 1 - j] = k[rows] >> j & 1
    out = np.packbits(bits)
    where = start + head
    out[where] = np.where(kind == 0, 0, np.where(kind == 1, 2, 16 + 2 * order))
    out[where[kind == 0] + 1] = x[kind == 0, 0] & 255
    for j in range(4):
        warm = (kind == 2) & (order > j)
        out[where[warm] + 1 + j] = x[warm, j] & 255
    flip = np.frombuffer(b"".join(payloads), dtype=np.uint8) ^ 128
    for i in np.nonzero(kind == 1)[0]:
        out[where[i] + 1 : where[i] + 1 + n[i]] = flip[first[i] : first[i] + n[i]]
    for i, h in enumerate(heads):
        out[start[i] : start[i] + head[i]] = np.frombuffer(h, dtype=np.uint8)
    crc = crc16_many(out, start, size - 2)
    out[start + size - 2], out[start + size - 1] = crc >> 8, crc & 255
    raw, streams, f = out.tobytes(), [], 0
    for payload, doc in zip(payloads, sizes):
        m = len(doc)
        begin, own = int(start[f]), size[f : f + m]
        points = b"".join(struct.pack(">QQH", i * BLOCK, int(start[f + i]) - begin, doc[i]) for i in range(m))
        packed = RATE << 44 | 0 << 41 | 7 << 36 | len(payload)
        info = struct.pack(">HH", BLOCK, BLOCK) + int(own.min()).to_bytes(3, "big") + int(own.max()).to_bytes(3, "big") + packed.to_bytes(8, "big") + hashlib.md5(payload.translate(FLIP)).digest()
        streams.append(b"fLaC\x00\x00\x00\x22" + info + b"\x83" + len(points).to_bytes(3, "big") + points + raw[begin : begin + int(own.sum())])
        f += m
    return streams


class Damaged(ValueError):
    """A stream whose structure or checksums don't hold."""


def parse_header(data: bytes) -> dict:
    """Stream information, seek points and where the frames begin."""
    if data[:4] != b"fLaC":
        raise Damaged("no FLAC stream")
    at, out, last = 4, {"seek": []}, False
    while not last:
        last, kind, size = bool(data[at] & 128), data[at] & 127, int.from_bytes(data[at + 1 : at + 4], "big")
        block = data[at + 4 : at + 4 + size]
        if kind == 0:
            packed = int.from_bytes(block[10:18], "big")
            out |= {"rate": packed >> 44, "channels": (packed >> 41 & 7) + 1, "bits": (packed >> 36 & 31) + 1, "samples": packed & (1 << 36) - 1, "md5": block[18:34]}
        elif kind == 3:
            out["seek"] = [p for p in struct.iter_unpack(">QQH", block) if p[0] != (1 << 64) - 1]
        at += 4 + size
    return out | {"frames": at}


def _lanes(buf: np.ndarray, bit: np.ndarray, k: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rice residuals of many partitions at once, and the bit after each: lanes sorted by falling count by the caller."""
    pad = np.concatenate([buf, np.zeros(16, dtype=np.uint8)]).astype(np.uint64)
    w = pad[:-1] << np.uint64(8) | pad[1:]
    w = w[:-2] << np.uint64(16) | w[2:]
    w = w[:-4] << np.uint64(32) | w[4:]
    steps = int(count[0])
    out = np.zeros((steps, len(bit)), dtype=np.int32)
    bit = bit.copy()
    live = np.searchsorted(-count, -np.arange(1, steps + 1), side="right")
    ku, one = k.astype(np.uint64), np.uint64(1)
    for i, n in enumerate(live):
        b = bit[:n]
        v = w[b >> 3] << (b & 7).astype(np.uint64)
        q = 53 - np.frexp((v >> np.uint64(11)).astype(np.float64))[1].astype(np.int64)
        if q.max() > MAX_UNARY:
            raise Damaged("a unary code is longer than this writer makes")
        kk = ku[:n]
        low = (v << (q.astype(np.uint64) + one)) >> one >> (np.uint64(63) - kk)
        u = (q << k[:n]) + low.astype(np.int64)
        out[i, :n] = u >> 1 ^ -(u & 1)
        bit[:n] = b + q + 1 + k[:n]
    return out, bit


def decode(streams: list[bytes]) -> list[bytes]:
    """The payloads of streams of this module's writer, every checksum verified."""
    frames: list[tuple[int, int, int, int]] = []  # start, size, samples, header bytes
    infos, base = [], 0
    for s in streams:
        info = parse_header(s)
        if (info["channels"], info["bits"]) != (1, 8):
            raise Damaged("lanes take 8-bit mono; use read_stream")
        points = info["seek"]
        ends = [p[1] for p in points[1:]] + [len(s) - info["frames"]]
        for i, ((sample, at, n), end) in enumerate(zip(points, ends)):
            begin = info["frames"] + at
            head = frame_header(i, n)
            if s[begin : begin + len(head)] != head or sample != i * BLOCK:
                raise Damaged(f"frame {i}: header, its CRC-8 or its sample offset is wrong")
            frames.append((base + begin, end - at, n, len(head)))
        infos.append(info)
        base += len(s)
    buf = np.frombuffer(b"".join(streams), dtype=np.uint8)
    start, size, n, head = np.array(frames, dtype=np.int64).T
    crc = crc16_many(buf, start, size - 2)
    if (crc != (buf[start + size - 2].astype(np.int64) << 8 | buf[start + size - 1])).any():
        raise Damaged("a frame's CRC-16 is wrong")
    at = start + head
    kind = buf[at] >> 1
    out = np.zeros(int(n.sum()), dtype=np.uint8)
    first = np.cumsum(n) - n
    for i in np.nonzero(kind <= 1)[0]:
        out[first[i] : first[i] + n[i]] = 128 ^ (buf[at[i] + 1] if kind[i] == 0 else buf[at[i] + 1 : at[i] + 1 + n[i]])
    lanes = np.nonzero((kind >= 8) & (kind <= 12))[0]
    if len(lanes) + (kind <= 1).sum() != len(kind):
        raise Damaged("a subframe this writer doesn't make; use read_stream")
    if len(lanes):
        order = (kind[lanes] - 8).astype(np.int64)
        sort = np.argsort(-(n[lanes] - order), kind="stable")
        lanes, order = lanes[sort], order[sort]
        body = at[lanes] + 1 + order
        k = ((buf[body].astype(np.int64) << 8 | buf[body + 1]) >> 6) & 15
        if (buf[body] >> 2).any():
            raise Damaged("partitioned residuals; use read_stream")
        residual, end = _lanes(buf, 8 * body + 10, k, n[lanes] - order)
        if ((end + 7) // 8 != start[lanes] + size[lanes] - 2).any():
            raise Damaged("a frame's bits don't end at its checksum")
        for o in range(5):
            on = np.nonzero(order == o)[0]
            if not len(on):
                continue
            x = residual[:, on].astype(np.int32)
            warm = np.stack([buf[at[lanes[on]] + 1 + j].astype(np.int8).astype(np.int32) for j in range(o)]) if o else np.zeros((0, len(on)), dtype=np.int32)
            for level in range(o, 0, -1):  # undo one difference at a time
                x = np.cumsum(np.concatenate([np.diff(warm, n=level - 1, axis=0)[-1:], x]), axis=0, dtype=np.int64).astype(np.int32)[1:]
            x = ((np.concatenate([warm, x]) + 128) & 255).astype(np.uint8)
            for c, lane in enumerate(lanes[on]):
                out[first[lane] : first[lane] + n[lane]] = x[: n[lane], c]
    raw, done, place = out.tobytes(), [], 0
    for info in infos:
        payload = raw[place : place + info["samples"]]
        place += info["samples"]
        if hashlib.md5(payload.translate(FLIP)).digest() != info["md5"]:
            raise Damaged("the MD5 of the samples is wrong")
        done.append(payload)
    return done


class _Bits:
    def __init__(self, data: bytes, at: int):
        self.data, self.at = data, at * 8

    def take(self, n: int) -> int:
        if not n:
            return 0
        a, b = self.at >> 3, (self.at + n + 7) >> 3
        v = int.from_bytes(self.data[a:b], "big") >> (8 * b - self.at - n) & (1 << n) - 1
        self.at += n
        return v

    def signed(self, n: int) -> int:
        v = self.take(n)
        return v - (1 << n) if n and v >> (n - 1) else v

    def unary(self) -> int:
        q = 0
        while not self.take(1):
            q += 1
        return q


def _subframe(r: _Bits, n: int, bits: int) -> list[int]:
    if r.take(1):
        raise Damaged("padding bit")
    kind, wasted = r.take(6), 0
    if r.take(1):
        wasted = r.unary() + 1
        bits -= wasted
    if kind == 0:
        x = [r.signed(bits)] * n
    elif kind == 1:
        x = [r.signed(bits) for _ in range(n)]
    else:
        order = kind - 8 if 8 <= kind <= 12 else kind - 31 if kind >= 32 else -1
        if order < 0:
            raise Damaged("reserved subframe")
        x = [r.signed(bits) for _ in range(order)]
        coefficients, shift = FIXED[order] if kind <= 12 else (), 0
        if kind >= 32:
            precision, shift = r.take(4) + 1, r.signed(5)
            coefficients = [r.signed(precision) for _ in range(order)]
        wide, parts = 5 if r.take(2) else 4, r.take(4)
        for p in range(1 << parts):
            k, left = r.take(wide), (n >> parts) - (order if p == 0 else 0)
            plain = r.take(5) if k == (1 << wide) - 1 else None
            for _ in range(left):
                if plain is not None:
                    e = r.signed(plain)
                else:
                    u = r.unary() << k | r.take(k)
                    e = u >> 1 ^ -(u & 1)
                x.append(e + (sum(c * x[-1 - j] for j, c in enumerate(coefficients)) >> shift))
    return [v << wasted for v in x]


def read_stream(data: bytes) -> Iterator[tuple[int, list[list[int]]]]:
    """Any FLAC stream of up to 8 channels, frame by frame: sample offset and samples of each channel, checksums verified."""
    info, at, sample = (h := parse_header(data)), h["frames"], 0
    while at < len(data):
        begin, r = at, _Bits(data, at)
        if r.take(14) != 0x3FFE or r.take(1):
            raise Damaged("no frame where one should be")
        r.take(1)
        size, rate, channel, depth = r.take(4), r.take(4), r.take(4), r.take(3)
        r.take(1)
        lead, more = r.take(8), 0
        while lead << more & 0x80:
            more += 1
        for _ in range(max(0, more - 1)):
            r.take(8)
        n = 192 if size == 1 else 576 << (size - 2) if 2 <= size <= 5 else r.take(8) + 1 if size == 6 else r.take(16) + 1 if size == 7 else 256 << (size - 8)
        r.take({12: 8, 13: 16, 14: 16}.get(rate, 0))
        if crc8(data[begin : r.at >> 3]) != r.take(8):
            raise Damaged("CRC-8")
        bits = info["bits"] if depth == 0 else {1: 8, 2: 12, 4: 16, 5: 20, 6: 24, 7: 32}[depth]
        count = channel + 1 if channel < 8 else 2
        side = {8: 1, 9: 0, 10: 1}.get(channel)
        x = [_subframe(r, n, bits + (c == side)) for c in range(count)]
        if channel == 8:
            x[1] = [a - b for a, b in zip(*x)]
        elif channel == 9:
            x[0] = [a + b for a, b in zip(*x)]
        elif channel == 10:
            mid = [m << 1 | s & 1 for m, s in zip(*x)]
            x = [[m + s >> 1 for m, s in zip(mid, x[1])], [m - s >> 1 for m, s in zip(mid, x[1])]]
        at = (r.at + 7) >> 3
        whole = np.frombuffer(data[begin:at], dtype=np.uint8)
        if int(crc16_many(whole, np.array([0]), np.array([len(whole)]))[0]) != int.from_bytes(data[at : at + 2], "big"):
            raise Damaged("CRC-16")
        at += 2
        yield sample, x
        sample += n


def payload_of(text: str | None) -> tuple[bytes, int]:
    raw = (text or "").encode("utf-8", "replace")
    return raw + bytes(-len(raw) % GROUP or (GROUP if not raw else 0)), len(raw)


def feature(payload: bytes) -> str:
    """Samples, peak, energy and sign changes of the read samples."""
    x = np.frombuffer(payload, dtype=np.uint8).astype(np.int64) - 128
    return f"samples={len(x)};peak={int(np.abs(x).max())};energy={int((x * x).sum())};crossings={int(((x[1:] < 0) != (x[:-1] < 0)).sum())}"


SCHEMA = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def store_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", media: bool = False) -> DataFrame:
    """Each text as a FLAC stream, read back from its stored bytes; with media, the stream itself is a column."""
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in sliced(batches, BATCH_BYTES):
            ids = pa.concat_arrays([b.column("doc_id") for b in group])
            made = [payload_of(t) for b in group for t in b.column("text").to_pylist()]
            streams = encode([p for p, _ in made])
            back = decode(streams)
            columns = [
                ids,
                pa.array([n for _, n in made], pa.int64()),
                pa.array([len(p) for p in back], pa.int64()),
                pa.array([hashlib.sha256(p).hexdigest() for p in back]),
                pa.array([zlib.crc32(p[-GROUP:]) for p in back], pa.int64()),
                pa.array([len(s) for s in streams], pa.int64()),
                pa.array([hashlib.sha256(s).hexdigest() for s in streams]),
                pa.array([feature(p) for p in back]),
            ] + ([pa.array(streams, pa.binary())] if media else [])
            yield pa.RecordBatch.from_arrays(columns, names=[c.split()[0] for c in SCHEMA.split(", ")] + ["media"] * media)

    return id_text(docs, id_col, text_col).mapInArrow(run, SCHEMA + (", media binary" if media else ""))


def pcm_blocks(media: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """Blocks of samples with their offsets, from a column of FLAC streams of any kind; a null or damaged stream gives one row that says so."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for key, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                rows, why = [], None if data is not None else "null"
                try:
                    for i, (sample, x) in enumerate(read_stream(data) if data is not None else ()):
                        rows.append((key, i, sample, len(x[0]), len(x), struct.pack(f"<{len(x) * len(x[0])}i", *(v for at in zip(*x) for v in at)), None))
                except (Damaged, IndexError, KeyError) as e:
                    why = str(e) or "damaged"
                if why:
                    rows.append((key, len(rows), None, 0, None, None, why))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types)], names=names) if rows else pa.RecordBatch.from_arrays([pa.array([], t) for t in types], names=names)

    names = ["doc_id", "block", "sample_offset", "n_samples", "channels", "pcm", "damage"]
    types = [pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.string()]
    return media.selectExpr(f"cast(`{id_col}` as long) doc_id", f"`{media_col}` media").mapInArrow(run, "doc_id long, block int, sample_offset long, n_samples int, channels int, pcm binary, damage string")
