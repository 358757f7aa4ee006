"""Toxicity: a support vector machine on the subsequence string kernel, with Nystroem landmarks.

The kernel counts common subsequences of characters with a decay for gaps, so an insult with inserted or spaced-out
characters stays close to itself. A sentence is the sum of its words' features; words are compared with a few dozen
landmark words, and the inverse square root of the landmarks' kernel makes the features whose inner product
approximates the sentence kernel. A text's score is that of its most toxic sentence.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coalval.llm.common import documents, text_slices, texts_of
from coalval.llm.language_id import fold
from coalval.shipping import map_arrow

FLUSH = 4 << 20
#: Words of each of two generations whose values a process keeps.
KEPT_UNITS = 300_000
#: Subsequences are listed one by one up to so many of a left word, so many of the right words times these words, and so many
#: sequences of letters; cells of a block of listed subsequences by right word.
PLACES, LISTED, SEQUENCES, CELLS = 4096, 1 << 22, 1 << 20, 1 << 21
#: Words' values of the model that this process used last.
SHARED: dict = {}
#: Ends of sentences: marks or breaks before space or the end, or a break. It begins with a set of characters, which re searches fast.
SENTENCE = re.compile(r"[.!?;\n\r](?:[.!?;\n\r]*(?=\s|$)|(?<=\n))")
STRIP = re.compile(r"^[^\w]+|[^\w]+$")
#: Longest word compared as one; longer ones are cut into overlapping pieces of this length.
PIECE = 24


def units(sentence: str) -> list[str]:
    """Lower-cased words without outer punctuation; a run of single characters becomes one word."""
    out: list[str] = []
    run: list[str] = []
    words = sentence.split()
    if "".join(words).isalnum() and 1 not in map(len, words):
        return words
    for word in words:
        if len(word) > 1 and not word[0].isalnum() or not word[-1].isalnum():
            word = STRIP.sub("", word) or word
        if len(word) == 1:
            run.append(word)
            continue
        if run:
            out.append("".join(run))
            run = []
        out.append(word)
    if run:
        out.append("".join(run))
    return out


def pieces(word: str) -> list[str]:
    if len(word) <= PIECE:
        return [word]
    return [word[i : i + PIECE] for i in range(0, len(word) - PIECE // 2, PIECE // 2)]


def grows(x: int, n: int, length: int) -> range:
    """States, the longest first, that place ``x`` of ``n`` changes: what they grow from is not all zeros yet, and enough places
    follow to make them whole. The others neither change a sum nor are read again."""
    return range(min(length - 1, x + 1), max(0, length - n + x), -1)


def by_length(words: list[str]) -> dict[int, list[int]]:
    out: dict[int, list[int]] = {}
    for i, w in enumerate(words):
        out.setdefault(len(w), []).append(i)
    return out


def characters(words: list[str]) -> np.ndarray:
    """Code points of words of one length, a row each."""
    return np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), "<u4").reshape(len(words), -1)


@lru_cache(maxsize=64)
def places_of(n: int, length: int, decay: float) -> tuple[np.ndarray, np.ndarray]:
    """Places of each subsequence of ``length`` of ``n`` characters, and its weight."""
    at = np.array(list(combinations(range(n), length)), np.intp).reshape(-1, length)
    return at, (decay ** (at[:, -1] - at[:, 0] + 1.0)).astype(np.float32)


@lru_cache(maxsize=4)
def listed(right: tuple[str, ...], length: int, decay: float) -> tuple[np.ndarray, np.ndarray, np.ndarray] | None:
    """(alphabet, row of each sequence of ``length`` letters, weights by row and right string) of the subsequences of the right
    strings; row 0 is that of all others. None where they are too many to list."""
    alphabet = np.array(sorted({ord(c) for w in right for c in w}), np.uint32)
    base = len(alphabet) + 1
    if length < 1 or base**length > SEQUENCES or sum(comb(len(w), length) for w in right) * len(right) > LISTED:
        return None
    keys, whose, weights = [], [], []
    for i, w in enumerate(right):
        if len(w) >= length:
            at, weight = places_of(len(w), length, decay)
            keys.append(sequences(np.searchsorted(alphabet, characters([w])), at, base)[0])
            whose.append(np.full(len(at), i))
            weights.append(weight)
    found, row = np.unique(np.concatenate(keys), return_inverse=True)
    table = np.zeros((len(found) + 1, len(right)), np.float32)
    np.add.at(table, (row + 1, np.concatenate(whose)), np.concatenate(weights))
    rows = np.zeros(base**length, np.int32)
    rows[found] = np.arange(1, len(found) + 1)
    return alphabet, rows, table


def sequences(letters: np.ndarray, at: np.ndarray, base: int) -> np.ndarray:
    """Number of the letters at each of the places, for each row."""
    out = letters[:, at[:, 0]]
    for k in range(1, at.shape[1]):
        out = out * base + letters[:, at[:, k]]
    return out


def add_listed(out: np.ndarray, left: list[str], which: list[int], length: int, decay: float, alphabet: np.ndarray, rows: np.ndarray, table: np.ndarray) -> None:
    """Kernel of the left strings ``which``, of one length: their subsequences are listed and those of the table are added."""
    at, weight = places_of(len(left[which[0]]), length, decay)
    step = max(1, CELLS // (len(at) * out.shape[1]))
    for start in range(0, len(which), step):
        part = np.array(which[start : start + step])
        chars = characters([left[i] for i in part])
        letter = np.minimum(np.searchsorted(alphabet, chars), len(alphabet) - 1)
        letter = np.where(alphabet[letter] == chars, letter, len(alphabet)).astype(np.int32)
        row = rows[sequences(letter, at, len(alphabet) + 1)]
        word, place = np.nonzero(row)  # word by word
        if len(word):
            first = np.flatnonzero(np.diff(word, prepend=-1))
            out[part[word[first]]] = np.add.reduceat(table[row[word, place]] * weight[place, None], first, axis=0)


def subsequence_kernel(left: list[str], right: list[str], length: int = 3, decay: float = 0.6) -> np.ndarray:
    """Gap-weighted common subsequences of ``length`` characters of each left and right string. Few short subsequences are listed
    and looked up; of longer strings and large alphabets they are counted by a dynamic programme."""
    out = np.zeros((len(left), len(right)))
    if not left or max(map(len, right), default=0) < length:
        return out
    table, rest = listed(tuple(right), length, decay), []
    for n, which in by_length(left).items():
        if n < length:
            continue
        if table and comb(n, length) <= PLACES:
            add_listed(out, left, which, length, decay, *table)
        else:
            rest += which
    if rest:
        out[rest] = counted([left[i] for i in rest], right, length, decay)
    return out


def counted(left: list[str], right: list[str], length: int, decay: float) -> np.ndarray:
    """The kernel by a dynamic programme over the characters of the left and a triangular product over those of the right."""
    out = np.zeros((len(left), len(right)))
    m = max(map(len, right))
    codes = np.full((len(right), m), -1, np.int64)
    for i, w in enumerate(right):
        codes[i, : len(w)] = [ord(c) for c in w]
    lag = np.arange(m)[None, :] - np.arange(m)[:, None]
    spread = np.where(lag >= 0, decay ** np.maximum(lag, 0.0), 0.0).astype(np.float32)
    # places of each character of the right strings, and of none for all others: looked up, not compared
    alphabet = np.unique(codes[codes >= 0])
    places = np.concatenate([codes[None] == alphabet[:, None, None], np.zeros((1, *codes.shape), bool)]).astype(np.float32) * np.float32(decay**2)
    ends = places @ spread  # common subsequences of one character
    for n, which in by_length(left).items():
        for start in range(0, len(which), 128):
            part = which[start : start + 128]
            chars = np.array([[ord(c) for c in left[i]] for i in part], np.int64)
            letter = np.minimum(np.searchsorted(alphabet, chars), len(alphabet) - 1)
            letter = np.where(alphabet[letter] == chars, letter, len(alphabet))
            # state[i][:, :, j]: weight of common subsequences of i characters that end before place j of the right
            state = [np.ones((len(part), len(right), m), np.float32)] + [np.zeros((len(part), len(right), m), np.float32) for _ in range(length - 1)]
            total = np.zeros((len(part), len(right)), np.float32)
            for x in range(n):
                hit = places[letter[:, x]]
                if x >= length - 1:  # before, the longest state is all zeros
                    total += np.einsum("bkm,bkm->bk", hit, state[-1])
                for i in grows(x, n, length):
                    grown = ends[letter[:, x]] if i == 1 else ((hit * state[i - 1]).reshape(-1, m) @ spread).reshape(hit.shape)
                    state[i] *= np.float32(decay)
                    state[i][:, :, 1:] += grown[:, :, :-1]
            out[part] = total
    return out


def self_kernel(words: list[str], length: int = 3, decay: float = 0.6) -> np.ndarray:
    """Each word's kernel with itself, once for the words whose characters are equal at the same places."""
    out = np.zeros(len(words))
    for n, which in by_length(words).items():
        if n < length or not n:
            continue
        chars = characters([words[i] for i in which])
        c = np.stack([(chars[:, : x + 1] == chars[:, x, None]).argmax(axis=1) for x in range(n)], axis=1).astype(np.min_scalar_type(n))
        _, some, pattern = np.unique(c.view(f"V{n * c.itemsize}")[:, 0], return_index=True, return_inverse=True)
        c, own = c[some], np.zeros(len(some))
        lag = np.arange(n)[None, :] - np.arange(n)[:, None]
        spread = np.where(lag >= 0, decay ** np.maximum(lag, 0.0), 0.0)
        state = [np.ones((len(c), n))] + [np.zeros((len(c), n)) for _ in range(length - 1)]
        for x in range(n):
            hit = (c[:, x, None] == c) * decay**2
            if x >= length - 1:
                own += (hit * state[-1]).sum(axis=1)
            for i in grows(x, n, length):
                grown = (hit * state[i - 1]) @ spread
                state[i] *= decay
                state[i][:, 1:] += grown[:, :-1]
        out[which] = own[pattern]
    return out


@dataclass
class ToxicModel:
    landmarks: list[str]
    norms: np.ndarray
    weights: np.ndarray  # of a word's normalised kernel with each landmark: the projection is folded in
    bias: float
    slope: float
    offset: float
    power: int = 4
    seen: dict[str, float] = field(default_factory=dict)
    aged: dict[str, float] = field(default_factory=dict)

    def __post_init__(self) -> None:
        self.share_seen()

    def share_seen(self) -> None:
        """Tasks of one Python worker unpickle a model each: those of equal content share the values of words."""
        key = hash((tuple(self.landmarks), self.power, self.norms.tobytes(), self.weights.tobytes()))
        if SHARED.get("key") != key:
            SHARED.update(key=key, seen={}, aged={})
        self.seen, self.aged = SHARED["seen"], SHARED["aged"]

    def features(self, words: list[str]) -> np.ndarray:
        own = np.maximum(self_kernel(words), 1e-12)
        k = subsequence_kernel(words, self.landmarks) / np.sqrt(own[:, None] * self.norms[None, :])
        return np.minimum(k, 1.0) ** self.power

    def learn(self, words: set[str]) -> None:
        """Values of words into ``seen``. A full generation ages; of that, words in use return and the others go with the next."""
        if len(self.seen) > KEPT_UNITS:
            self.aged.clear()
            self.aged.update(self.seen)
            self.seen.clear()
        new = words.difference(self.seen)
        kept = new.intersection(self.aged)
        self.seen.update(zip(kept, map(self.aged.__getitem__, kept), strict=True))
        new = list(new - kept)
        parts = [pieces(w) for w in new]
        cut = [p for ps in parts for p in ps]
        value = (self.features(cut) @ self.weights).tolist() if cut else []
        at = 0
        for w, ps in zip(new, parts, strict=True):
            self.seen[w] = value[at] if len(ps) == 1 else sum(value[at : at + len(ps)])
            at += len(ps)

    def decisions(self, texts: list[str]) -> np.ndarray:
        rows = [[units(s) for s in SENTENCE.split(t.lower())] for t in texts]
        self.learn(set().union(*[s for r in rows for s in r]))
        get = self.seen.__getitem__
        return np.array([max((sum(map(get, s)) for s in r if s), default=0.0) + self.bias for r in rows])

    def scores(self, texts: list[str]) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * self.decisions(texts) + self.offset, -35, 35)))

    def __getstate__(self) -> dict:
        return self.__dict__ | {"seen": {}, "aged": {}}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state)
        self.share_seen()


def svm(x: np.ndarray, y: np.ndarray, weight: np.ndarray, passes: int = 40, c: float = 1.0, seed: int = 3) -> tuple[np.ndarray, float]:
    """Linear SVM by dual coordinate descent; the last feature is the bias."""
    x = np.hstack([x, np.ones((len(x), 1))])
    alpha, w = np.zeros(len(x)), np.zeros(x.shape[1])
    square = (x * x).sum(axis=1)
    rng = np.random.default_rng(seed)
    for _ in range(passes):
        for i in rng.permutation(len(x)):
            grad = y[i] * (x[i] @ w) - 1
            new = min(max(alpha[i] - grad / square[i], 0.0), c * weight[i])
            if new != alpha[i]:
                w += (new - alpha[i]) * y[i] * x[i]
                alpha[i] = new
    return w[:-1], float(w[-1])


def train(texts: list[str], labels: list[int], landmarks: int = 32, rounds: int = 2, power: int = 4) -> ToxicModel:
    """Labelled texts teach by their sentences: a clean text's are all clean, of a toxic text the most toxic one counts.

    Landmarks are the words that most set toxic texts apart, and some common words of clean ones.
    """
    rows = [[u for u in (units(s) for s in SENTENCE.split(t.lower())) if u] for t in texts]
    y = np.array(labels, np.int64)
    bad, good = Counter(), Counter()
    for r, label in zip(rows, labels, strict=True):
        (bad if label else good).update({p for s in r for w in s for p in pieces(w) if len(p) >= 3})
    n_bad, n_good = max(1, int(y.sum())), max(1, int((1 - y).sum()))
    gain = {w: n * np.log(((n + 0.5) / n_bad) / ((good[w] + 0.5) / n_good)) for w, n in bad.items() if n >= 3}
    chosen = sorted(gain, key=lambda w: (-gain[w], w))[: landmarks * 7 // 8]
    chosen += [w for w, _ in sorted(good.items(), key=lambda x: (-x[1], x[0])) if w not in chosen][: landmarks - len(chosen)]
    if not chosen:
        return ToxicModel(["non"], np.ones(1), np.zeros(1), 0.0, 1.0, float(np.log(n_bad / n_good)) if len(y) else 0.0)
    model = ToxicModel(chosen, np.maximum(self_kernel(chosen), 1e-12), np.zeros(len(chosen)), 0.0, 1.0, 0.0, power)
    kernel = model.features(chosen)
    value, vector = np.linalg.eigh((kernel + kernel.T) / 2)
    root = vector @ np.diag(1 / np.sqrt(np.maximum(value, 1e-3))) @ vector.T  # Nystroem: inverse square root
    words = sorted({p for r in rows for s in r for w in s for p in pieces(w)})
    at = {w: i for i, w in enumerate(words)}
    known = np.concatenate([model.features(words[i : i + 20_000]) for i in range(0, len(words), 20_000)]) @ root
    sums = [np.array([known[[at[p] for w in s for p in pieces(w)]].sum(axis=0) for s in r]) if r else np.zeros((1, len(chosen))) for r in rows]
    lead = root @ np.array([1.0] * (landmarks * 7 // 8) + [0.0] * len(chosen))[: len(chosen)]
    lead, bias = lead, 0.0
    for _ in range(rounds + 1):
        # most toxic sentence of every text; of clean texts also further ones, so that length alone doesn't tell
        pick = [s[np.argmax(s @ lead)] for s in sums]
        more = [s[k] for s, label in zip(sums, labels, strict=True) if not label for k in np.argsort(-(s @ lead))[1:3]]
        x = np.array(pick + more)
        sign = np.concatenate([2 * y - 1, -np.ones(len(more), np.int64)])
        weight = np.where(sign > 0, len(sign) / (2 * n_bad), len(sign) / (2 * max(1, (sign < 0).sum())))
        lead, bias = svm(x, sign, weight)
    model.weights, model.bias = root @ lead, bias
    model.share_seen()
    d = np.array([(s @ lead).max() for s in sums]) + bias
    model.slope, model.offset = platt(d, y)
    return model


def platt(d: np.ndarray, y: np.ndarray, steps: int = 100) -> tuple[float, float]:
    """Logistic calibration of decisions by Newton's method, with smoothed targets."""
    n1, n0 = y.sum(), (1 - y).sum()
    t = np.where(y > 0, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    w = np.array([1.0, 0.0])
    x = np.stack([d, np.ones(len(d))], axis=1)
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -35, 35)))
        hess = (x * (p * (1 - p))[:, None]).T @ x + 1e-6 * np.eye(2)
        step = np.linalg.solve(hess, x.T @ (p - t) + 1e-6 * w)
        w = w - np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-8:
            break
    return float(w[0]), float(w[1])


def cross_validated(texts: list[str], labels: list[int], landmarks: tuple[int, ...] = (24, 32, 40), folds: int = 3) -> dict[int, float]:
    """Area under the curve for each number of landmarks, over folds of learning rows alone: how ``train``'s default is chosen."""
    y, out = np.array(labels), {}
    for n in landmarks:
        score = np.zeros(len(y))
        for k in range(folds):
            own = np.arange(len(y)) % folds == k
            model = train([t for t, o in zip(texts, own, strict=True) if not o], y[~own].tolist(), n)
            score[own] = model.decisions([t for t, o in zip(texts, own, strict=True) if o])
        rank = score.argsort().argsort()[y > 0] + 1.0
        n1, n0 = int((y > 0).sum()), int((y == 0).sum())
        out[n] = float((rank.sum() - n1 * (n1 + 1) / 2) / max(1, n1 * n0))
    return out


def sample_rows(docs: DataFrame, labels: DataFrame, folds: int = 5, held: int = 0, rows: int = 2500, total: int = 64 << 20) -> list[tuple[str, int]]:
    """Whole texts and labels that ``fit`` learns from, and nothing else reaches the driver: of each label the first ``rows``
    labelled rows of the other folds in hash order, as long as their texts hold at most ``total`` bytes together."""
    own = labels.where((fold("doc_id", folds) != held) & F.col("toxic").isNotNull()).select("doc_id", "toxic")
    sample = []
    for label in (1, 0):
        chosen = own.where(F.col("toxic") == label).select("doc_id", F.xxhash64("doc_id").alias("h")).distinct().orderBy("h", "doc_id").limit(rows)
        named = F.broadcast(docs.sparkSession.createDataFrame(chosen.collect(), chosen.schema))  # at most ``rows`` ids
        found = docs.where(F.col("text").isNotNull()).select("doc_id", "text").join(named, "doc_id").groupBy("doc_id", "h").agg(F.max("text").alias("t"))
        sizes = sorted((r["h"], r["doc_id"], r["n"]) for r in found.select("h", "doc_id", F.octet_length("t").alias("n")).collect())
        fits = [i for (_, i, _), upto in zip(sizes, np.cumsum([n for _, _, n in sizes]).tolist(), strict=True) if upto <= total]
        texts = found.where(F.col("doc_id").isin(fits)).collect() if len(fits) < len(sizes) else found.collect()
        sample += [(r["t"], label) for r in sorted(texts, key=lambda r: (r["h"], r["t"]))]
    return sample


def fit(docs: DataFrame, labels: DataFrame, folds: int = 5, held: int = 0, rows: int = 2500, total: int = 64 << 20) -> ToxicModel:
    """Train on the whole texts of ``sample_rows`` (its bound: ``rows`` of each label, ``total`` bytes of each). Null labels and
    texts teach nothing, an id that repeats teaches once. The prior of the labels is put back by their share among all
    labelled rows of those folds. Without labelled rows, or with one label alone, the score is constant or near it."""
    own = labels.where((fold("doc_id", folds) != held) & F.col("toxic").isNotNull())
    sample = sample_rows(docs, labels, folds, held, rows, total)
    counts = {r["toxic"]: r["count"] for r in own.groupBy("toxic").count().collect()}
    model = train([t for t, _ in sample], [y for _, y in sample])
    n1, n0 = sum(y for _, y in sample), sum(1 - y for _, y in sample)
    if n1 and n0:
        model.offset += float(np.log(counts[1] / counts[0]) - np.log(n1 / n0))
    return model


def score_toxicity(docs: DataFrame, model: ToxicModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, score) of whole texts, row by row; null and empty texts have the score of no toxic sentence.

    A word of over PIECE characters counts as its overlapping pieces, whose values are added. Equal texts have equal scores;
    rows that repeat an id are rows of their own; an empty table gives an empty result; other columns are not read.
    """
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in text_slices(batch, text_col, FLUSH):
                score = model.scores([t.decode("utf-8", "replace") for t in texts_of(batch, text_col, a, b)])
                yield pa.RecordBatch.from_arrays([batch.column(id_col).slice(a, b - a), pa.array(score, pa.float64())], names=[id_col, "score"])

    return map_arrow(docs.select(id_col, text_col), run, f"`{id_col}` {kind}, score double")


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    scored = score_toxicity(docs, fit(docs, documents(spark, sf_dir, "labels")))
    return scored.withColumn("held_out", fold("doc_id", 5) == 0).withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
