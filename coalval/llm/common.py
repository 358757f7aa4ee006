"""Shared pieces: plan size, settled tables, Arrow chunks, vectorised rolling hashes, removal of spans."""

from __future__ import annotations

import gc
import hashlib
import tempfile
import time
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

U64 = np.uint64
#: Odd 64-bit multipliers of the rolling hashes (fixed values, any odd numbers would do).
BASE, MIX_A, MIX_B = 0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB


def documents(spark: SparkSession, sf_dir: str, table: str = "documents") -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def plan_bytes(df: DataFrame) -> int:
    """Catalyst's size estimate of a plan (file sizes for scans): no job is run."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def buckets_for(df: DataFrame, growth: float, target: int = 16 << 20, text: str = "text") -> int:
    """Shuffle buckets so that one holds about ``target`` bytes of ``growth`` times the input, at any size of the input."""
    at_least = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions", "200"))
    size = plan_bytes(df)
    if size > 1 << 55:  # Catalyst doesn't know (an RDD's rows, a checkpoint): the texts are measured
        size = df.agg(F.sum(F.octet_length(text))).first()[0] or 0
    return int(max(at_least, min(size * growth // target + 1, 1 << 24)))


# ---------------------------------------------------------------- settled tables

#: Runtime setting that frees the shuffle files of an SQL execution when it ends (Spark 4).
FREE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_folder(spark: SparkSession) -> str:
    """A folder of this application in spark.checkpoint.dir, gone when the application ends. Only where that setting is
    missing (tests) a local folder is made."""
    top = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if top is None:
        top = "file://" + tempfile.mkdtemp(prefix="coalval-")
        spark.sparkContext.setCheckpointDir(top)
    path = f"{top}/settled-{spark.sparkContext.applicationId}"
    _path(spark, path)[1].deleteOnExit(_path(spark, path)[0])
    return path


def _path(spark: SparkSession, name: str) -> tuple:
    sc = spark.sparkContext
    path = sc._jvm.org.apache.hadoop.fs.Path(name)
    return path, path.getFileSystem(sc._jsc.hadoopConfiguration())


class Settled:
    """Tables written once to the shared folder, so that lost executors cost no lineage, and dropped as soon as they are
    used up. The shuffles that made a table are freed when it stands."""

    def __init__(self, spark: SparkSession) -> None:
        self.spark, self.paths = spark, {}

    def __call__(self, df: DataFrame, *used: DataFrame, heavy: bool = False) -> DataFrame:
        """``df`` as a table; the tables ``used`` go. ``heavy``: much was shuffled, so the driver collects its garbage at once,
        which frees the shuffles that the setting doesn't reach (those below Python stages)."""
        path = f"{shared_folder(self.spark)}/{uuid.uuid4().hex}"
        conf = self.spark.conf
        before = conf.get(FREE, None)
        try:
            if before is not None:
                conf.set(FREE, "true")
            df.select("*").write.option("compression", "zstd").parquet(path)  # the setting counts where a plan is made
        finally:
            if before is not None:
                conf.set(FREE, before)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.paths[id(out)] = (out, path)
        self.drop(*used)
        if heavy:
            for pause in (0.5, 0.2):  # the listeners hold a plan a moment longer
                time.sleep(pause)
                gc.collect()
                self.spark.sparkContext._jvm.System.gc()
        return out

    def drop(self, *tables: DataFrame) -> None:
        for t in tables:
            if id(t) in self.paths:
                path, files = _path(self.spark, self.paths.pop(id(t))[1])
                files.delete(path, True)


# ---------------------------------------------------------------- Arrow


def text_slices(batch: pa.RecordBatch, text: str, limit: int) -> Iterator[tuple[int, int]]:
    """Row ranges of about ``limit`` bytes of text (a longer text is a range of its own)."""
    n = batch.num_rows
    if not n:
        return
    size = np.asarray(pc.fill_null(pc.binary_length(batch.column(text)), 0)).astype(np.int64)
    ends = np.cumsum(size)
    start = 0
    while start < n:
        base = ends[start - 1] if start else 0
        stop = max(start + 1, int(np.searchsorted(ends, base + limit, side="right")))
        yield start, stop
        start = stop


def texts_of(batch: pa.RecordBatch, text: str, start: int, stop: int) -> list[bytes]:
    """UTF-8 bytes of each row; null becomes empty."""
    col = batch.column(text).slice(start, stop - start)
    kind = pa.large_binary() if pa.types.is_large_string(col.type) else pa.binary()
    return [x or b"" for x in col.cast(kind).to_pylist()]


# ---------------------------------------------------------------- hashes


class Rolling:
    """Hashes of all windows of a sequence from one prefix sum modulo 2^64.

    The prefix sum holds value[i] * BASE^i; a window's difference times BASE^-start depends on content alone.
    """

    def __init__(self) -> None:
        self.size = 0
        rng = np.random.default_rng(20240229)
        self.table = rng.integers(1, 2**63, 256, dtype=np.int64).astype(U64) * U64(2) + U64(1)

    def grow(self, n: int) -> None:
        if n > self.size:
            n = max(n, 2 * self.size, 1 << 16)
            with np.errstate(over="ignore"):
                self.power = powers(BASE, n)
                self.inverse = powers(pow(BASE, -1, 1 << 64), n)
            self.size = n

    def prefix(self, values: np.ndarray) -> np.ndarray:
        """Prefix sums, one longer than ``values`` (uint64, or bytes that go through a random table)."""
        self.grow(len(values) + 1)
        if values.dtype == np.uint8:
            values = self.table[values]
        out = np.zeros(len(values) + 1, U64)
        with np.errstate(over="ignore"):
            np.cumsum(values * self.power[: len(values)], out=out[1:])
        return out

    def windows(self, prefix: np.ndarray, k: int) -> np.ndarray:
        """Raw hash of each window of k values."""
        n = len(prefix) - k
        if n <= 0:
            return np.zeros(0, U64)
        with np.errstate(over="ignore"):
            return (prefix[k:] - prefix[:n]) * self.inverse[:n]

    def spans(self, prefix: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return (prefix[stop] - prefix[start]) * self.inverse[start]


def powers(base: int, n: int) -> np.ndarray:
    out = np.ones(n, U64)
    with np.errstate(over="ignore"):
        out[1:] = U64(base)
        np.multiply.accumulate(out, out=out)
    return out


ROLLING = Rolling()


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> U64(30))) * U64(MIX_A)
        x = (x ^ (x >> U64(27))) * U64(MIX_B)
        return x ^ (x >> U64(31))


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each run of w values, by doubling."""
    if len(x) < w:
        return x[:0]
    have = 1
    while 2 * have <= w:
        x = np.minimum(x[:-have], x[have:])
        have *= 2
    return np.minimum(x[: len(x) - (w - have)], x[w - have :]) if have < w else x


# ---------------------------------------------------------------- removal of spans


def covered(n: int, starts: np.ndarray, stops: np.ndarray) -> np.ndarray:
    """Boolean mask of n places that lie in any [start, stop)."""
    step = np.zeros(n + 1, np.int64)
    np.add.at(step, starts, 1)
    np.add.at(step, np.minimum(stops, n), -1)
    return np.cumsum(step[:n]) > 0


def sha256(data: bytes) -> str:
    return hashlib.sha256(data).hexdigest()


def with_spans(docs: DataFrame, spans: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Each document (id, text) with its list of [start, stop) spans, null where it has none.

    Spans are grouped by document, so a group is bounded by one text; the join is on the unique document id.
    """
    lists = spans.groupBy(id_col).agg(F.collect_list(F.struct("start", "stop")).alias("spans"))
    return docs.select(id_col, text_col).join(lists, id_col, "left")


def span_arrays(batch: pa.RecordBatch, i: int) -> tuple[np.ndarray, np.ndarray]:
    """Starts and stops of row i of the ``spans`` column."""
    s = batch.column("spans")
    if not s[i].is_valid:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    v = s[i].values
    return np.asarray(v.field("start")).astype(np.int64), np.asarray(v.field("stop")).astype(np.int64)
