"""Runs of windows that share a minimiser, packed per bucket, and their way through one shuffle.

Both span-level deduplicators use this: equal windows have equal minimisers, so they meet in one bucket.
A run ("super-k-mer") is sent once as packed bytes rather than window by window. Before the shuffle equal runs of
one flush collapse into the earliest (a combiner), so a passage that a third of all rows share costs at most one run
for each flush. A bucket travels as zstd blobs, a few for each task.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame

from coalval.llm.common import Settled
from coalval.shipping import map_arrow

SPAN_FIELDS = "doc_id long, start long, stop long"
SPAN_ARROW = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("stop", pa.int64())])
BLOB_ARROW = pa.schema([("bucket", pa.int32()), ("blob", pa.binary())])


@dataclass
class Runs:
    """Columns of runs: document, first window, number of windows, minimiser fingerprint and where it stands in the run,
    first byte in ``data`` and number of bytes."""

    doc: np.ndarray
    first: np.ndarray
    count: np.ndarray
    print: np.ndarray
    seed: np.ndarray
    start: np.ndarray
    size: np.ndarray
    data: np.ndarray

    def take(self, at: np.ndarray) -> Runs:
        """Some of the runs, over the same bytes."""
        return Runs(*(getattr(self, f)[at] for f in COLUMNS), self.data)

    def bytes_of(self, i: int) -> bytes:
        a = int(self.start[i])
        return self.data[a : a + int(self.size[i])].tobytes()

    def gathered(self) -> np.ndarray:
        """The bytes of all runs, one after another."""
        ends = np.cumsum(self.size)
        if not len(ends):
            return self.data[:0]
        return self.data[np.arange(ends[-1]) + np.repeat(self.start - (ends - self.size), self.size)]

    @staticmethod
    def concat(parts: list[Runs]) -> Runs:
        if not parts:
            return Runs(*(np.zeros(0, np.uint32 if f == "print" else np.int64) for f in COLUMNS), np.zeros(0, np.uint8))
        shift = np.cumsum([0, *(len(p.data) for p in parts)])
        own = [np.concatenate([getattr(p, f) + (shift[i] if f == "start" else 0) if f == "start" else getattr(p, f) for i, p in enumerate(parts)]) for f in COLUMNS]
        return Runs(*own, np.concatenate([p.data for p in parts]))


COLUMNS = ("doc", "first", "count", "print", "seed", "start", "size")
#: Columns of a blob: kinds of the runs' columns, then ready spans and bytes.
KINDS = (np.int64, np.int64, np.int32, np.uint32, np.int32, np.int32)


def runs_between(least: np.ndarray, valid: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last window of each run: neighbours among the valid windows with one minimiser at one place."""
    new, stop = valid.copy(), valid.copy()
    change = least[1:] != least[:-1]
    new[1:] &= change | ~valid[:-1]
    stop[:-1] &= change | ~valid[1:]
    return np.flatnonzero(new), np.flatnonzero(stop)


def pack(runs: Runs, press: zstandard.ZstdCompressor, spans: list[np.ndarray]) -> bytes:
    """One blob: how many runs and ready spans, their columns, the lengths and bytes of the runs."""
    done = np.concatenate(spans) if spans else np.zeros((0, 3), np.int64)
    columns = (np.diff(runs.doc, prepend=0), runs.first, runs.count, runs.print, runs.seed, runs.size)
    parts = [np.array([len(runs.doc), len(done)], np.int64), *(c.astype(k) for c, k in zip(columns, KINDS, strict=True)), np.ascontiguousarray(done), runs.gathered()]
    return press.compress(b"".join(p.tobytes() for p in parts))


def unpack(blob: bytes, press: zstandard.ZstdDecompressor) -> tuple[Runs, np.ndarray]:
    raw = press.decompress(blob)
    n, m = np.frombuffer(raw, np.int64, 2).tolist()
    at, out = 16, []
    for kind, k in (*((kind, n) for kind in KINDS), (np.int64, 3 * m)):
        out.append(np.frombuffer(raw, kind, k, at))
        at += k * np.dtype(kind).itemsize
    step, first, count, prints, seed, size, done = out
    size = size.astype(np.int64)
    return Runs(np.cumsum(step), first, count.astype(np.int64), prints, seed.astype(np.int64), np.cumsum(size) - size, size, np.frombuffer(raw, np.uint8, offset=at)), done.reshape(m, 3)


def combine(runs: Runs, among: np.ndarray | None = None) -> tuple[Runs, np.ndarray]:
    """Keep the first of equal runs (rows are in document order); the windows of the others are ready spans. Only the runs
    ``among`` are looked at (the others are known to have no equal)."""
    seen: dict[bytes, int] = {}
    put = seen.setdefault
    late = np.zeros(len(runs.doc), bool)
    for i in range(len(runs.doc)) if among is None else among.tolist():
        late[i] = put(runs.bytes_of(i), i) != i
    if not late.any():
        return runs, np.zeros((0, 3), np.int64)
    spans = np.stack([runs.doc[late], runs.first[late], runs.first[late] + runs.count[late]], axis=1)
    return runs.take(np.flatnonzero(~late)), spans


def several(*keys: np.ndarray) -> np.ndarray:
    """Whether a row's keys occur in another row."""
    order = np.lexsort(keys)
    same = np.ones(max(0, len(order) - 1), bool)
    for k in keys:
        k = k[order]
        same &= k[1:] == k[:-1]
    out = np.zeros(len(order), bool)
    out[order[1:][same]] = True
    out[order[:-1][same]] = True
    return out


def send(runs: Runs, buckets: int) -> Iterator[pa.RecordBatch]:
    """Blobs of a flush; runs must be sorted by (document, first window)."""
    runs, done = combine(runs, np.flatnonzero(several(runs.print, runs.size, runs.seed)))
    if not len(runs.doc):
        return
    bucket = (runs.print.astype(np.uint64) * np.uint64(0x9E3779B1) >> np.uint64(7)) % np.uint64(buckets)
    order = np.argsort(bucket, kind="stable")
    cuts = np.flatnonzero(np.diff(bucket[order])) + 1
    press = zstandard.ZstdCompressor(level=3)
    keys, blobs = [], []
    for k, at in enumerate(np.split(order, cuts)):
        keys.append(int(bucket[at[0]]))
        blobs.append(pack(runs.take(at), press, [done] if not k else []))
        if len(blobs) >= 256:
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int32()), pa.array(blobs, pa.binary())], schema=BLOB_ARROW)
            keys, blobs = [], []
    if blobs:
        yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int32()), pa.array(blobs, pa.binary())], schema=BLOB_ARROW)


def span_batches(rows: np.ndarray, size: int = 100_000) -> Iterator[pa.RecordBatch]:
    for i in range(0, len(rows), size):
        part = rows[i : i + size]
        yield pa.RecordBatch.from_arrays([pa.array(part[:, j]) for j in range(3)], schema=SPAN_ARROW)


def resolve(runs: Runs, alike: Callable[[Runs], np.ndarray], inner: Callable[[Runs], np.ndarray]) -> np.ndarray:
    """Spans of windows of one bucket that start earlier elsewhere.

    Runs whose minimiser occurs once hold no repeated window and go first; then those that are ``alike`` no other run around
    their minimiser; equal runs collapse; ``inner`` compares the windows of what is left.
    """

    def repeated(r: Runs) -> Runs:
        r = r.take(np.flatnonzero(several(r.print)))
        return r.take(np.flatnonzero(alike(r))) if len(r.doc) else r

    runs = repeated(runs)
    if not len(runs.doc):
        return np.zeros((0, 3), np.int64)
    runs, late = combine(runs.take(np.lexsort((runs.first, runs.doc))))
    runs = repeated(runs)
    return np.concatenate([late, inner(runs)]) if len(runs.doc) else late


def alike_around(runs: Runs, left: np.ndarray, right: np.ndarray, seed: np.ndarray, half: int) -> np.ndarray:
    """Runs that agree with another on the minimiser and ``half`` bytes before it, or ``half`` after.

    Two equal windows hold the minimiser at one place; what they have besides it is at least 2 * ``half`` bytes, so one side
    has ``half`` or more. ``left`` and ``right``: bytes of the run before and after the minimiser of ``seed`` bytes.
    """
    raw, at = runs.data.tobytes(), runs.start + left
    out = np.zeros(len(at), bool)
    for ok, a, b in ((left >= half, at - half, at + seed), (right >= half, at, at + seed + half)):
        some = np.flatnonzero(ok)
        names = np.fromiter((hash(raw[i:j]) for i, j in zip(a[some].tolist(), b[some].tolist(), strict=True)), np.int64, len(some))
        out[some[several(names)]] = True
    return out


def repeated_spans(docs: DataFrame, runs_of: Callable[[pa.RecordBatch], Iterator[Runs]], alike: Callable[[Runs], np.ndarray], inner: Callable[[Runs], np.ndarray], buckets: int) -> DataFrame:
    """(doc_id, start, stop) of window starts whose window also starts earlier; one shuffle of blobs, which is freed when
    the spans stand in the shared folder."""

    def forward(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for runs in runs_of(batch):
                yield from send(runs, buckets)

    def backward(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[bytes]] = {}
        for batch in batches:
            for key, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                held.setdefault(key, []).append(blob)
        press = zstandard.ZstdDecompressor()
        for key in list(held):
            parts = [unpack(x, press) for x in held.pop(key)]
            found = [done for _, done in parts]
            found.append(resolve(Runs.concat([r for r, _ in parts]), alike, inner))
            yield from span_batches(np.concatenate(found))

    blobs = map_arrow(docs, forward, "bucket int, blob binary")
    return Settled(docs.sparkSession)(map_arrow(blobs.repartition(buckets, "bucket"), backward, SPAN_FIELDS), heavy=True)
