"""Substring deduplication of words: super-k-mer partitioning, exact window counts by sorting in the bucket."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coalval.llm.common import ROLLING, U64, buckets_for, covered, documents, mix, sha256, sliding_min, span_arrays, text_slices, texts_of, with_spans
from coalval.llm.superkmers import Runs, repeated_spans, runs_between
from coalval.shipping import map_arrow

#: Words are runs of other characters than these (fixed values of the contract: space and \\x09-\\x0D).
WORD_GAPS = b" \t\n\x0b\x0c\r"
FLUSH = 3 << 20


def word_runs(ids: np.ndarray, texts: list[bytes], window: int, seed_words: int) -> Runs:
    """Runs of windows of words that share the least hash of ``seed_words`` consecutive words."""
    order = np.argsort(ids, kind="stable")
    words = [texts[i].split() for i in order]
    count = np.fromiter(map(len, words), np.int64, len(words))
    if count.sum() < window:
        return Runs.concat([])
    data = np.frombuffer(b" ".join([b" ".join(w) for w in words if w]) + b" ", np.uint8)
    ends = np.flatnonzero(data == 32)
    starts = np.concatenate([[0], ends[:-1] + 1])
    hashes = mix(ROLLING.spans(ROLLING.prefix(data), starts, ends))
    seeds = mix(ROLLING.windows(ROLLING.prefix(hashes), seed_words)) >> U64(32)
    # with its place in the low bits, a minimum is the leftmost: a run's windows share one place of one minimiser
    least = sliding_min((seeds << U64(32)) | np.arange(len(seeds), dtype=U64), window - seed_words + 1)
    owner = np.repeat(np.arange(len(words)), count)
    base = np.cumsum(count) - count
    first, last = runs_between(least, owner[: len(least)] == owner[window - 1 :])
    if not len(first):
        return Runs.concat([])
    at = owner[first]
    seed = starts[(least[first] & U64(0xFFFFFFFF)).astype(np.int64)] - starts[first]
    return Runs(ids[order][at].astype(np.int64), first - base[at], last - first + 1, (least[first] >> U64(32)).astype(np.uint32), seed, starts[first], ends[last + window - 1] - starts[first], data)


def later_word_windows(runs: Runs, window: int) -> np.ndarray:
    """Sort all windows of a bucket as byte strings; of each run of equals all but the earliest are repeats."""
    wins, where = [], []
    for k in range(len(runs.doc)):
        words = runs.bytes_of(k).split(b" ")
        for i in range(len(words) - window + 1):
            wins.append(b" ".join(words[i : i + window]))
            where.append((k, i))
    order = sorted(range(len(wins)), key=wins.__getitem__)
    late = sorted(where[b] for a, b in zip(order, order[1:], strict=False) if wins[a] == wins[b])
    out = [(runs.doc[k], runs.first[k] + i, runs.first[k] + i + 1) for k, i in late]
    return np.array(out, np.int64).reshape(-1, 3)


def repeated_windows(docs: DataFrame, window: int = 20, seed_words: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, start, stop): places, in words, where a window starts whose words also start earlier.

    Null and empty texts have no window; equal texts and ties are decided by id, then by place; any further columns of
    ``docs`` are left alone. Ids must be unique: rows with one id count as one document in two parts.
    """

    def runs_of(batch: pa.RecordBatch) -> Iterator[Runs]:
        ids = np.asarray(batch.column(0))
        for a, b in text_slices(batch, batch.schema.names[1], FLUSH):
            yield word_runs(ids[a:b], texts_of(batch, batch.schema.names[1], a, b), window, seed_words)

    src = docs.select(id_col, text_col).where(F.col(id_col).isNotNull())
    spans = repeated_spans(src, runs_of, lambda r: np.ones(len(r.doc), bool), lambda r: later_word_windows(r, window), buckets_for(src, 6, 8 << 20, text_col))
    return spans.withColumnRenamed("doc_id", id_col) if id_col != "doc_id" else spans


def substring_dedup(docs: DataFrame, window: int = 20, seed_words: int = 5, id_col: str = "doc_id", text_col: str = "text", texts: bool = True) -> DataFrame:
    """Documents without the words that repeat an earlier window.

    Returns id, n_words, n_removed, kept_text (words joined by one space; null where ``texts`` is off) and kept_sha256.
    Null, empty and blank texts: 0 words, empty kept text. An empty table gives an empty result.
    """
    joined = with_spans(docs, repeated_windows(docs, window, seed_words, id_col, text_col), id_col, text_col)

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in text_slices(batch, text_col, FLUSH):
                n, gone, kept, digest = [], [], [], []
                for i, text in enumerate(texts_of(batch, text_col, a, b), a):
                    words = text.split()
                    starts, stops = span_arrays(batch, i)
                    n.append(len(words))
                    if len(starts):
                        drop = covered(len(words), starts, stops + (window - 1))
                        words = [w for w, d in zip(words, drop.tolist(), strict=True) if not d]
                    gone.append(n[-1] - len(words))
                    out = b" ".join(words)
                    kept.append(out.decode() if texts else None)
                    digest.append(sha256(out))
                yield pa.RecordBatch.from_arrays([batch.column(id_col).slice(a, b - a), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.string()), pa.array(digest, pa.string())], names=[id_col, "n_words", "n_removed", "kept_text", "kept_sha256"])

    kind = docs.schema[id_col].dataType.simpleString()
    return map_arrow(joined, keep, f"`{id_col}` {kind}, n_words long, n_removed long, kept_text string, kept_sha256 string")


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup(documents(spark, sf_dir), texts=False).drop("kept_text")
