"""Byte-level deduplication of repeated strings by longest-previous-factor arrays.

A suffix array of the whole corpus fits no machine. Strings of 100 bytes that are equal share a minimiser, so runs of
windows meet in buckets. Each bucket puts the suffixes of its runs, in (document, place) order, into suffix order; the
previous and the next smaller position there are the only candidates for the longest earlier match of a place. Where that
factor is as long as a window, the window is a later copy; the first stays.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coalval.llm.common import ROLLING, U64, buckets_for, covered, documents, sha256, sliding_min, span_arrays, text_slices, texts_of, with_spans
from coalval.llm.superkmers import Runs, alike_around, repeated_spans, runs_between
from coalval.shipping import map_arrow

FLUSH = 2 << 20
#: Bytes of one suffix array; a bucket with more goes on in groups of whole minimisers.
ARRAY = 1 << 20


def suffix_ranks(data: np.ndarray, depth: int) -> np.ndarray:
    """Rank of every suffix by its first ``depth`` values (at most 256 each): equal prefixes share a rank, which is the
    place of their first in suffix order. Prefix doubling, with only the ties of the step before sorted again."""
    n = len(data)
    have = min(6, depth)
    value = data.astype(np.int64) + 1
    key = np.zeros(n, np.int64)
    for i in range(min(have, n)):
        key <<= 9
        key[: n - i] += value[i:]
    order = np.argsort(key, kind="stable")
    head = np.flatnonzero(np.diff(key[order], prepend=-1))
    size = np.diff(head, append=n)
    rank = np.empty(n, np.int64)
    rank[order] = np.repeat(head, size)
    tied = order[np.repeat(size > 1, size)]
    while have < depth and len(tied):
        step = min(have, depth - have)
        after = np.zeros(len(tied), np.int64)
        inside = tied + step < n
        after[inside] = rank[tied[inside] + step] + 1
        key = rank[tied] * (n + 1) + after
        by = np.argsort(key, kind="stable")
        tied, key = tied[by], key[by]
        old = rank[tied]
        at = np.arange(len(tied))
        new_old = np.diff(old, prepend=-1) != 0
        new_key = np.diff(key, prepend=-1) != 0
        old_head = np.maximum.accumulate(np.where(new_old, at, 0))
        key_head = np.maximum.accumulate(np.where(new_key, at, 0))
        rank[tied] = old + key_head - old_head
        size = np.diff(np.flatnonzero(new_key), append=len(tied))
        tied = tied[np.repeat(size > 1, size)]
        have += step
    return rank


def previous_smaller(order: np.ndarray) -> np.ndarray:
    """For each place of a permutation, the nearest place before it with a smaller value (-1: none).

    All places jump at once along what others have found. The few that need many jumps look through the minima of blocks,
    and if they aren't few, a scan with a stack ends the search.
    """
    near = np.arange(-1, len(order) - 1)
    far = np.flatnonzero((near >= 0) & (order[near] > order))
    for _ in range(24):
        if not len(far):
            return near
        near[far] = near[near[far]]
        at = near[far]
        far = far[(at >= 0) & (order[at] > order[far])]
    if len(far) <= len(order) // 40:
        block = 1024
        least = np.minimum.reduceat(order, np.arange(0, len(order), block))
        for i in far.tolist():
            v, stop = order[i], int(near[i]) + 1
            start = (stop - 1) // block * block
            hit = np.flatnonzero(order[start:stop] < v)
            if not len(hit):
                under = np.flatnonzero(least[: start // block] < v)
                if not len(under):
                    near[i] = -1
                    continue
                start = int(under[-1]) * block
                hit = np.flatnonzero(order[start : start + block] < v)
            near[i] = start + hit[-1]
        return near
    stack: list[int] = []
    values, out = order.tolist(), []
    for i, v in enumerate(values):
        while stack and values[stack[-1]] > v:
            stack.pop()
        out.append(stack[-1] if stack else -1)
        stack.append(i)
    return np.array(out, np.int64)


def common_prefixes(data: np.ndarray, a: np.ndarray, b: np.ndarray, most: np.ndarray) -> np.ndarray:
    """How many bytes agree from places a and b on, at most ``most``; eight at once."""
    eight = np.ndarray((len(data) + 1,), "<u8", np.concatenate([data, np.zeros(8, np.uint8)]).tobytes(), strides=(1,))
    out, alive, done = most.copy(), np.flatnonzero(most > 0), 0
    while len(alive):
        x = eight[a[alive] + done] ^ eight[b[alive] + done]
        differ = x != 0
        low = x[differ]
        with np.errstate(over="ignore"):
            zeros = np.bitwise_count((low & (~low + U64(1))) - U64(1)) >> 3  # equal bytes before the first other
        at = alive[differ]
        out[at] = np.minimum(out[at], done + zeros.astype(np.int64))
        done += 8
        alive = alive[~differ]
        alive = alive[most[alive] > done]
    return out


def previous_factors(data: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """The longest-previous-factor array of values 0..255, in which 256 ends a run: for each place the length (at most
    ``depth``, and within its run) of the longest string from there that also starts earlier, and where that is (-1: nowhere).

    The two candidates of a place are its previous and next smaller text positions in suffix order.
    """
    n = len(data)
    best, where = np.zeros(n, np.int64), np.full(n, -1, np.int64)
    if not n:
        return best, where
    rank = suffix_ranks(data, depth)
    order = np.argsort(rank, kind="stable")  # ties of rank by position
    ends = np.append(np.flatnonzero(data == 256), n)
    rest = np.minimum(ends[np.searchsorted(ends, np.arange(n))] - np.arange(n), depth)
    low = np.where(data == 256, 0, data).astype(np.uint8)
    for back in (False, True):
        line = order[::-1] if back else order
        near = previous_smaller(line)
        ok = np.flatnonzero(near >= 0)
        a, b = line[ok], line[near[ok]]
        length = np.minimum(rest[a], rest[b])
        apart = np.flatnonzero(rank[a] != rank[b])  # equal ranks agree all the way
        length[apart] = common_prefixes(low, a[apart], b[apart], length[apart])
        better = length > best[a]
        best[a[better]], where[a[better]] = length[better], b[better]
    return best, where


def later_byte_windows(runs: Runs, window: int) -> np.ndarray:
    """Windows of a bucket that start earlier: places of its runs whose longest previous factor reaches a window."""
    order = np.argsort(runs.print, kind="stable")
    size = runs.size[order]
    first_of = np.flatnonzero(np.diff(runs.print[order], prepend=runs.print[order[0]] ^ np.uint32(1)))
    total = np.cumsum(size)
    groups, start = [], 0
    for stop in [*first_of[1:].tolist(), len(order)]:
        if total[stop - 1] - (total[start - 1] if start else 0) > ARRAY or stop == len(order):
            groups.append(order[start:stop])
            start = stop
    out = []
    for at in groups:
        part = runs.take(np.sort(at))  # documents and places ascend
        size = part.size + 1
        base = np.cumsum(size) - size
        data = np.full(int(size.sum()), 256, np.int64)  # what no text has ends each run: no match crosses it
        data[np.arange(int(part.size.sum())) + np.repeat(np.arange(len(size)), part.size)] = part.gathered()
        factor, _ = previous_factors(data, window)
        owner = np.repeat(np.arange(len(size)), size)
        hit = np.flatnonzero(factor >= window)
        if len(hit):
            who, start = owner[hit], part.first[owner[hit]] + hit - base[owner[hit]]
            heads = np.flatnonzero(np.concatenate([[True], (np.diff(who) != 0) | (np.diff(start) != 1)]))
            tails = np.concatenate([heads[1:], [len(hit)]]) - 1
            out.append(np.stack([part.doc[who[heads]], start[heads], start[tails] + 1], axis=1))
    return np.concatenate(out) if out else np.zeros((0, 3), np.int64)


def alike_bytes(runs: Runs, window: int, seed: int) -> np.ndarray:
    return alike_around(runs, runs.seed, runs.size - seed - runs.seed, np.full(len(runs.doc), seed), (window - seed) // 2)


def byte_runs(ids: np.ndarray, texts: list[bytes], window: int, seed_bytes: int) -> Runs:
    """Runs of windows of bytes that share the least hash of ``seed_bytes`` consecutive bytes."""
    order = np.argsort(ids, kind="stable")
    size = np.fromiter((len(texts[i]) for i in order), np.int64, len(order))
    flat = b"".join([texts[i] for i in order])
    if len(flat) < window:
        return Runs.concat([])
    with np.errstate(over="ignore"):
        seeds = (ROLLING.windows(ROLLING.prefix(np.frombuffer(flat, np.uint8)), seed_bytes) * U64(0xD6E8FEB86659FD93)) >> U64(32)
    # with its place in the low bits, a minimum is the leftmost: a run's windows share one place of one minimiser
    least = sliding_min((seeds << U64(32)) | np.arange(len(seeds), dtype=U64), window - seed_bytes + 1)
    stop_of = np.cumsum(size)
    base = stop_of - size
    edge = np.zeros(len(flat) + 1, np.int32)  # +1 where windows begin to fit a text, -1 where they cease
    fits = size >= window
    np.add.at(edge, base[fits], 1)
    np.add.at(edge, stop_of[fits] - window + 1, -1)
    valid = np.cumsum(edge[: len(least)]) > 0
    first, last = runs_between(least, valid)
    if not len(first):
        return Runs.concat([])
    at = np.searchsorted(stop_of, first, side="right")
    seed = (least[first] & U64(0xFFFFFFFF)).astype(np.int64) - first
    return Runs(ids[order][at].astype(np.int64), first - base[at], last - first + 1, (least[first] >> U64(32)).astype(np.uint32), seed, first, last - first + window, np.frombuffer(flat, np.uint8))


def repeated_strings(docs: DataFrame, window: int = 100, seed_bytes: int = 16, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, start, stop): byte places where a string of ``window`` bytes starts that also starts earlier."""

    def runs_of(batch: pa.RecordBatch) -> Iterator[Runs]:
        ids = np.asarray(batch.column(0))
        for a, b in text_slices(batch, batch.schema.names[1], FLUSH):
            yield byte_runs(ids[a:b], texts_of(batch, batch.schema.names[1], a, b), window, seed_bytes)

    src = docs.select(id_col, text_col).where(F.col(id_col).isNotNull())
    spans = repeated_spans(src, runs_of, lambda r: alike_bytes(r, window, seed_bytes), lambda r: later_byte_windows(r, window), buckets_for(src, 6, 8 << 20, text_col))
    return spans.withColumnRenamed("doc_id", id_col) if id_col != "doc_id" else spans


def suffix_dedup(docs: DataFrame, window: int = 100, seed_bytes: int = 16, id_col: str = "doc_id", text_col: str = "text", texts: bool = True) -> DataFrame:
    """Documents without the bytes that repeat an earlier string of ``window`` bytes.

    Returns id, n_bytes, n_removed, n_spans, kept (remaining bytes; null where ``texts`` is off: a cut may split a
    character, so they are binary) and kept_sha256. Null counts as empty: 0 bytes, empty result. Rows of equal text
    are judged by id; an empty table gives an empty result; further columns are left alone.
    """
    joined = with_spans(docs, repeated_strings(docs, window, seed_bytes, id_col, text_col), id_col, text_col)

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in text_slices(batch, text_col, FLUSH):
                n, gone, runs, kept, digest = [], [], [], [], []
                for i, text in enumerate(texts_of(batch, text_col, a, b), a):
                    starts, stops = span_arrays(batch, i)
                    n.append(len(text))
                    out, cuts = text, 0
                    if len(starts):
                        drop = covered(len(text), starts, stops + (window - 1))
                        out = np.frombuffer(text, np.uint8)[~drop].tobytes()
                        cuts = int(np.count_nonzero(np.diff(drop.astype(np.int8), prepend=0) == 1))
                    gone.append(len(text) - len(out))
                    runs.append(cuts)
                    kept.append(out if texts else None)
                    digest.append(sha256(out))
                yield pa.RecordBatch.from_arrays([batch.column(id_col).slice(a, b - a), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(runs, pa.int64()), pa.array(kept, pa.binary()), pa.array(digest, pa.string())], names=[id_col, "n_bytes", "n_removed", "n_spans", "kept", "kept_sha256"])

    kind = docs.schema[id_col].dataType.simpleString()
    return map_arrow(joined, keep, f"`{id_col}` {kind}, n_bytes long, n_removed long, n_spans long, kept binary, kept_sha256 string")


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup(documents(spark, sf_dir), texts=False).drop("kept")
