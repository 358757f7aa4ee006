"""BPE encoding and decoding with segment trees over the ranks of adjacent pairs.

A word's tree holds, for each symbol, the rank of the pair with its right neighbour and its place; the root is the leftmost
pair of the lowest rank. A merge changes three leaves, so it costs three walks to the root, until the root is empty.
Trees of many words advance in lockstep as rows of one array. Words are encoded once and kept.
"""

from __future__ import annotations

import json
import re
import unicodedata
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from coalval.llm.common import documents, sha256, text_slices, texts_of
from coalval.shipping import map_arrow

NONE = np.int64(1) << 62
FLUSH = 2 << 20
KEPT_WORDS = 200_000
_MODELS: dict[int, BpeModel] = {}


def byte_letters() -> list[str]:
    """The printable character that stands for each byte in a byte-level vocabulary."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return [chr(b) if b in plain else chr(256 + rest.index(b)) for b in range(256)]


class BpeModel:
    """A vocabulary file of the tokenizers library: BPE of lower-cased, byte-level words with an end-of-word suffix."""

    def __init__(self, source: bytes) -> None:
        spec = json.loads(source)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        suffix = model.get("end_of_word_suffix") or ""
        self.tokens = {i: t for t, i in self.vocab.items()}
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.tokens.update({i: t for t, i in self.special.items()})
        self.cut = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        split = next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        self.words = regex.compile(split)
        letters = byte_letters()
        self.inner = np.array([self.vocab[c] for c in letters], np.int64)
        self.final = np.array([self.vocab[c + suffix] for c in letters], np.int64)
        pairs = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
        self.width = len(self.vocab) + 1
        key = np.array([self.vocab[a] * self.width + self.vocab[b] for a, b in pairs], np.int64)
        self.merged = np.array([self.vocab[a + b] for a, b in pairs], np.int64)
        order = np.argsort(key, kind="stable")
        self.key, self.rank = key[order], order.astype(np.int64)
        self.seen: dict[str, tuple[int, bytes, str]] = {}

    def ranks(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Rank of each pair, NONE where it isn't mergeable or a side is missing (negative)."""
        key = a * self.width + b
        at = np.minimum(np.searchsorted(self.key, key), len(self.key) - 1)
        return np.where((self.key[at] == key) & (a >= 0) & (b >= 0), self.rank[at], NONE)

    def merge(self, words: list[np.ndarray]) -> list[np.ndarray]:
        """Final symbols of words of initial symbols."""
        out: list[np.ndarray] = [w for w in words]
        by_size: dict[int, list[int]] = {}
        for i, w in enumerate(words):
            if len(w) > 1:
                by_size.setdefault(1 << (len(w) - 1).bit_length(), []).append(i)
        for size, which in by_size.items():
            step = max(1, (1 << 18) // size)
            for at in range(0, len(which), step):
                part = which[at : at + step]
                for i, w in zip(part, self._lockstep([words[i] for i in part], size), strict=True):
                    out[i] = w
        return out

    def _lockstep(self, words: list[np.ndarray], size: int) -> list[np.ndarray]:
        n = len(words)
        count = np.fromiter(map(len, words), np.int64, n)
        sym = np.full((n, size + 1), -1, np.int64)  # column ``size`` stands for "no neighbour"
        place = np.arange(size)
        sym[:, :size][place[None, :] < count[:, None]] = np.concatenate(words)
        right = np.tile(np.arange(1, size + 2), (n, 1))
        right[right >= count[:, None]] = size
        left = np.tile(np.concatenate([[size], np.arange(size)]), (n, 1))
        tree = np.full((n, 2 * size), NONE, np.int64)
        rank = self.ranks(sym[:, :size], np.take_along_axis(sym, right[:, :size], 1))
        tree[:, size:] = np.where(rank < NONE, rank * size + place, NONE)
        for i in range(size - 1, 0, -1):
            tree[:, i] = np.minimum(tree[:, 2 * i], tree[:, 2 * i + 1])
        live = np.flatnonzero(tree[:, 1] < NONE)
        while len(live):
            root = tree[live, 1]
            at = root % size
            gone = right[live, at]
            after = right[live, gone]
            sym[live, at] = self.merged[root // size]
            sym[live, gone] = -1
            right[live, at] = after
            left[live, after] = at
            before = left[live, at]
            self._leaf(tree, sym, live, at, after, size)
            self._leaf(tree, sym, live, gone, np.full(len(live), size), size)
            some = before < size
            self._leaf(tree, sym, live[some], before[some], at[some], size)
            live = live[tree[live, 1] < NONE]
        return [row[row >= 0] for row in sym]

    def _leaf(self, tree: np.ndarray, sym: np.ndarray, rows: np.ndarray, at: np.ndarray, right: np.ndarray, size: int) -> None:
        """Point update: the leaf at ``at`` and all nodes above it."""
        rank = self.ranks(sym[rows, at], sym[rows, right])
        node = at + size
        tree[rows, node] = np.where(rank < NONE, rank * size + at, NONE)
        while size > 1:
            node = node >> 1
            tree[rows, node] = np.minimum(tree[rows, 2 * node], tree[rows, 2 * node + 1])
            size >>= 1

    def split(self, text: str) -> list[str]:
        """Words and special tokens of a text, in order."""
        parts = self.cut.split(text) if self.cut and any(s in text for s in self.special) else [text]
        out: list[str] = []
        for part in parts:
            if part in self.special:
                out.append(part)
            elif part:
                plain = unicodedata.normalize("NFC", part).replace("Σ", "σ").lower()
                out += self.words.findall(plain)
        return out

    def learn(self, words: set[str]) -> None:
        """Encode words that are not kept yet. Special tokens never come out of ``split`` as words."""
        if len(self.seen) > KEPT_WORDS:
            self.seen.clear()
        new = [w for w in words if w not in self.seen]
        start = []
        for w in new:
            raw = np.frombuffer(w.encode("utf-8", "surrogatepass"), np.uint8)
            symbols = self.inner[raw]
            symbols[-1] = self.final[raw[-1]]
            start.append(symbols)
        for w, ids in zip(new, self.merge(start), strict=True):
            if w in self.special:
                ids = np.array([self.special[w]], np.int64)
            self.seen[w] = (len(ids), ids.astype("<u4").tobytes(), " ".join(self.tokens[i] for i in ids.tolist()))

    def encode_many(self, texts: list[str]) -> list[list[tuple[int, bytes, str]]]:
        split = [self.split(t) for t in texts]
        self.learn(set().union(*split))
        get = self.seen.__getitem__
        return [list(map(get, words)) for words in split]

    def decode(self, ids) -> str:
        """Tokens joined by a space: the file names no decoder. Special tokens stay."""
        return " ".join(self.tokens[i] for i in ids)


def load(source: bytes) -> BpeModel:
    """The model of a file, kept by each Python worker."""
    key = zlib.crc32(source)
    if key not in _MODELS:
        _MODELS[key] = BpeModel(source)
    return _MODELS[key]


def bpe_encode(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", digests: bool = False) -> DataFrame:
    """Each document's tokens: id, n_tokens, ids array<int>, decoded; or with ``digests`` ids_sha256, decoded_sha256.

    Null counts as empty: no tokens. Strings of special tokens in a text become those tokens. Ids may repeat or be null:
    rows are independent. Other columns are not read.
    """
    with open(vocabulary, "rb") as f:
        source = f.read()
    kind = docs.schema[id_col].dataType.simpleString()

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = load(source)
        for batch in batches:
            for a, b in text_slices(batch, text_col, FLUSH):
                rows = model.encode_many([t.decode("utf-8", "replace") for t in texts_of(batch, text_col, a, b)])
                ids = [b"".join([x[1] for x in r]) for r in rows]
                text = [" ".join([x[2] for x in r]) for r in rows]
                cols = [batch.column(id_col).slice(a, b - a), pa.array([len(x) // 4 for x in ids], pa.int64())]
                if digests:
                    cols += [pa.array([sha256(x) for x in ids]), pa.array([sha256(x.encode()) for x in text])]
                    yield pa.RecordBatch.from_arrays(cols, names=[id_col, "n_tokens", "ids_sha256", "decoded_sha256"])
                else:
                    cols += [pa.array([np.frombuffer(x, "<u4").astype(np.int32) for x in ids], pa.list_(pa.int32())), pa.array(text, pa.string())]
                    yield pa.RecordBatch.from_arrays(cols, names=[id_col, "n_tokens", "ids", "decoded"])

    rest = "ids_sha256 string, decoded_sha256 string" if digests else "ids array<int>, decoded string"
    return map_arrow(docs.select(id_col, text_col), encode, f"`{id_col}` {kind}, n_tokens long, {rest}")


def bpe_decode(tokens: DataFrame, vocabulary: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """(id, text) of arrays of token ids; a null array gives an empty text."""
    with open(vocabulary, "rb") as f:
        source = f.read()
    kind = tokens.schema[id_col].dataType.simpleString()

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = load(source)
        for batch in batches:
            text = [model.decode(x or []) for x in batch.column(ids_col).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(id_col), pa.array(text, pa.string())], names=[id_col, "text"])

    return map_arrow(tokens.select(id_col, ids_col), decode, f"`{id_col}` {kind}, text string")


def public_vocabulary() -> str:
    from coalval import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op9_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe_encode(documents(spark, sf_dir), public_vocabulary(), digests=True)
