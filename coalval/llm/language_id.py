"""Language identification: averaged hashed subword embeddings, a linear softmax, calibrated rejection.

Trained by stochastic gradient descent in numpy on a bounded sample of labelled rows; scoring folds embeddings and
softmax into one table of a row for each hash, so a text costs one lookup for each subword.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from coalval.llm.common import ROLLING, U64, documents, text_slices, texts_of
from coalval.shipping import map_arrow

LETTER = regex.compile(r"\p{L}")
FLUSH = 2 << 20
#: Lengths of subwords in bytes, and bits of their hash.
GRAMS, BITS = (2, 3, 4, 5), 16
_KEEP = np.full(256, 32, np.uint8)
_KEEP[97:123] = np.arange(97, 123)
_KEEP[128:] = np.arange(128, 256)


def subwords(data: np.ndarray) -> list[np.ndarray]:
    """Hash of the subword of each length that starts at each byte."""
    prefix = ROLLING.prefix(data)
    with np.errstate(over="ignore"):
        return [((ROLLING.windows(prefix, n) * U64(0xD6E8FEB86659FD93 + 2 * n)) >> U64(64 - BITS)).astype(np.int64) for n in GRAMS]


def plain(text: bytes) -> bytes:
    """Lower-cased, with a space for all but letters, between spaces."""
    return b" " + _KEEP[np.frombuffer(text.decode("utf-8", "replace").lower().encode(), np.uint8)].tobytes() + b" "


@dataclass
class LanguageModel:
    languages: list[str]
    table: np.ndarray  # a row of logits for each hash
    bias: np.ndarray
    temperature: float
    threshold: float

    def logits(self, texts: list[bytes]) -> np.ndarray:
        out = np.tile(self.bias.astype(np.float64), (len(texts), 1))
        rows = [plain(t) for t in texts]
        size = np.fromiter(map(len, rows), np.int64, len(rows))
        if not len(rows):
            return out
        base = np.cumsum(size) - size
        data = np.frombuffer(b"".join(rows), np.uint8)
        total, seen = np.zeros_like(out), np.zeros(len(rows))
        for n, h in zip(GRAMS, subwords(data), strict=True):
            value = self.table[h]
            fits = np.maximum(size - n + 1, 0)
            for i in range(len(rows)):  # a text's own subwords: none reaches into the next text
                if fits[i]:
                    total[i] += value[base[i] : base[i] + fits[i]].sum(axis=0, dtype=np.float64)
            seen += fits
        return out + total / np.maximum(seen, 1)[:, None]

    def predict(self, texts: list[bytes]) -> tuple[list[str], np.ndarray, list[bool]]:
        """Language, calibrated probability, rejected. Texts without a letter: 'und', 0, rejected."""
        z = self.logits(texts) / self.temperature
        p = np.exp(z - z.max(axis=1, keepdims=True))
        p /= p.sum(axis=1, keepdims=True)
        best = p.argmax(axis=1)
        score = p[np.arange(len(texts)), best]
        has = np.array([bool(LETTER.search(t.decode("utf-8", "replace"))) for t in texts])
        lang = [self.languages[i] if h else "und" for i, h in zip(best.tolist(), has.tolist(), strict=True)]
        score = np.where(has, score, 0.0)
        return lang, score, (~has | (score < self.threshold)).tolist()


def train(texts: list[bytes], languages: list[str], dim: int = 16, epochs: int = 4, rate: float = 0.5, seed: int = 7) -> LanguageModel:
    """SGD on pieces of random length, so that short texts are known too; a tenth of the rows is kept for calibration."""
    rng = np.random.default_rng(seed)
    names = sorted(set(languages)) or ["und"]
    y = np.array([names.index(x) for x in languages], np.int64)
    hold = np.arange(len(texts)) % 10 == 9 if len(texts) >= 50 else np.zeros(len(texts), bool)
    emb = rng.normal(0, 1 / dim, (1 << BITS, dim)).astype(np.float32)
    out = np.zeros((dim, len(names)), np.float32)
    bias = np.zeros(len(names), np.float32)
    rows = [np.frombuffer(plain(t), np.uint8) for t in texts]
    fit = np.flatnonzero(~hold)
    steps, done = max(1, epochs * len(fit)), 0
    for _ in range(epochs):
        for i in rng.permutation(fit):
            data = rows[i]
            n = min(len(data), int(rng.choice((24, 60, 150, 400))))
            at = int(rng.integers(0, len(data) - n + 1))
            h = np.concatenate(subwords(data[at : at + n]))
            lr, done = rate * (1 - done / steps), done + 1
            if not len(h):
                continue
            mean = emb[h].mean(axis=0)
            z = mean @ out + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[y[i]] -= 1
            back = out @ p
            out -= lr * np.outer(mean, p)
            bias -= lr * 0.1 * p
            np.add.at(emb, h, (-lr * 10 / len(h)) * back)
    model = LanguageModel(names, (emb @ out).astype(np.float32), bias, 1.0, 0.0)
    check = np.flatnonzero(hold)
    if len(check):
        z = model.logits([texts[i] for i in check])
        true = y[check]

        def loss(t: float) -> float:
            s = z / t
            s = s - s.max(axis=1, keepdims=True)
            return float((np.log(np.exp(s).sum(axis=1)) - s[np.arange(len(s)), true]).mean())

        model.temperature = float(min((0.05 * 1.15**k for k in range(45)), key=loss))
        _, score, _ = model.predict([texts[i] for i in check])
        right = score[z.argmax(axis=1) == true]
        # reject what is less sure than all but a thousandth of the right answers, and than a coin
        model.threshold = float(min(0.5, np.quantile(right, 0.001))) if len(right) else 0.0
    return model


def fold(id_col: str, folds: int) -> Column:
    return F.crc32(F.col(id_col).cast("string")) % folds


#: Windows over a longer text that ``fit`` takes its characters from.
WINDOWS = 8


def fit(docs: DataFrame, where: Column, rows: int = 4000, chars: int = 20_000, languages: int = 1000, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> LanguageModel:
    """Train on labelled rows, of each language the first in hash order, ``rows`` in all where the languages have them (a
    rare language has all its rows in). Of a text of over ``chars`` characters WINDOWS windows spread over the whole of it
    are taken. These, and at most ``languages`` (the most frequent), bound the sample that reaches the driver.
    Null languages and null texts teach nothing; an id that repeats teaches once."""
    src = docs.where(where & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(id_col).alias("i"), F.col(lang_col).alias("l"), F.col(text_col).alias("t"))
    counts = src.groupBy("l").count().orderBy(F.desc("count"), "l").limit(languages).collect()
    share = max(1, rows // max(1, len(counts)))
    marks = F.xxhash64("i")
    chosen = []
    if counts:
        # about a half more than a language's share by their hash, of which the driver keeps the first
        part = docs.sparkSession.createDataFrame([(r["l"], min(1.0, (1.5 * share + 30) / r["count"])) for r in counts], "l string, part double")
        low = src.select("i", "l", marks.alias("h")).join(F.broadcast(part), "l").where("pmod(h, 1000003) < part * 1000003").select("i", "l", "h").distinct()
        seen: dict[str, int] = {}
        for r in sorted(low.collect(), key=lambda r: (r["h"] % 1000003, r["h"], r["i"])):
            seen[r["l"]] = seen.get(r["l"], 0) + 1
            if seen[r["l"]] <= share:
                chosen.append((r["i"], r["h"]))
    named = F.broadcast(docs.sparkSession.createDataFrame(chosen, docs.select(F.col(id_col).alias("i"), marks.alias("h") if id_col == "i" else F.xxhash64(F.col(id_col)).alias("h")).schema))
    size = chars // WINDOWS
    piece = F.expr(f"CASE WHEN length(t) <= {chars} THEN t ELSE array_join(transform(sequence(0, {WINDOWS - 1}), j -> substring(t, CAST(1 + j * (length(t) - {size}) div {WINDOWS - 1} AS int), {size})), ' ') END").alias("t")
    sample = src.join(named, "i").select("i", "l", "h", piece).groupBy("i", "h").agg(F.max_by("t", F.struct("l", "t")).alias("t"), F.max("l").alias("l")).collect()
    sample.sort(key=lambda r: (r["h"], r["t"]))
    return train([r["t"].encode() for r in sample], [r["l"] for r in sample])


def identify(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, lang_pred, score, rejected) of whole texts, row by row. Null, empty and letterless texts: 'und', 0, rejected.

    Equal texts have equal rows; rows that repeat an id are rows of their own; an empty table gives an empty result; other
    columns are not read. A model without languages predicts ``und``.
    """
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in text_slices(batch, text_col, FLUSH):
                lang, score, rejected = model.predict(texts_of(batch, text_col, a, b))
                yield pa.RecordBatch.from_arrays([batch.column(id_col).slice(a, b - a), pa.array(lang), pa.array(score, pa.float64()), pa.array(rejected, pa.bool_())], names=[id_col, "lang_pred", "score", "rejected"])

    return map_arrow(docs.select(id_col, text_col), run, f"`{id_col}` {kind}, lang_pred string, score double, rejected boolean")


def keep_identified(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that are not rejected, with all their columns."""
    gone = identify(docs, model, id_col, text_col).where("rejected").select(id_col)
    return docs.join(gone, id_col, "left_anti").select(*docs.columns)


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = fit(docs, fold("doc_id", 4) != 2)
    return identify(docs, model).withColumn("held_out", fold("doc_id", 4) == 2)
