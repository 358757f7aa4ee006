"""Shingle sets of texts: hashed for signatures and counts, and by the words themselves to compare two texts."""

from __future__ import annotations

from hashlib import blake2b

import numpy as np

from coalval.llm.common import U64, mix

#: Odd multipliers by lane and place in a shingle.
PLACES = np.random.default_rng(20240301).integers(1, 2**63, (2, 64), dtype=np.int64).astype(U64) * U64(2) + U64(1)


#: Bytes that separate words (space and \\x09-\\x0D), as a table over bytes.
GAP = np.zeros(256, bool)
GAP[[9, 10, 11, 12, 13, 32]] = True
#: A word's bytes go by eights up to this many; longer words go by their BLAKE2b digest.
LONG = 256
KEYS, ODDS = np.random.default_rng(20240302).integers(1, 2**63, (2, 2, LONG // 8 + 1), dtype=np.int64).astype(U64) * U64(2) + U64(1)
LOW = np.array([(1 << 8 * i) - 1 for i in range(8)] + [(1 << 64) - 1], U64)


def word_values(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Number of words of each text, and two 64-bit values of every word (A-Z lower-cased).

    Each eight bytes of a word go through a keyed bijection of all 64 bits before they are summed, so no structure of
    letters makes values agree, as it would with a polynomial in the bytes.
    """
    data = np.frombuffer(b"\n".join([*texts, b" " * 8]).lower(), np.uint8)
    gap = GAP[data]
    starts = np.flatnonzero(gap[:-1] & ~gap[1:]) + 1
    if len(data) and not gap[0]:
        starts = np.concatenate([[0], starts])
    ends = np.flatnonzero(~gap[:-1] & gap[1:]) + 1
    size = ends - starts
    stop_of = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)) + 1)
    count = np.diff(np.searchsorted(starts, stop_of), prepend=0)
    eight = np.ndarray((max(0, len(data) - 7),), "<u8", data.tobytes(), strides=(1,))
    with np.errstate(over="ignore"):
        out = np.empty((2, len(starts)), U64)
        out[:] = size.astype(U64) * ODDS[:, -1:]
        left, part = np.arange(len(starts)), 0
        while len(left):
            rest = size[left] - 8 * part
            x = eight[starts[left] + 8 * part] & LOW[np.minimum(rest, 8)]
            for lane in (0, 1):
                out[lane, left] += mix(x ^ KEYS[lane, part]) * ODDS[lane, part]
            part += 1
            left = left[(rest > 8) & (size[left] <= LONG)]
        for i in np.flatnonzero(size > LONG).tolist():
            out[:, i] = np.frombuffer(blake2b(data[starts[i] : ends[i]].tobytes(), digest_size=16).digest(), U64)
    return count, out


def words_of(texts: list[bytes]) -> list[list[bytes]]:
    """Words of each text, A-Z lower-cased: runs of other bytes than space and \\x09-\\x0D (as bytes.split has it)."""
    return [t.lower().split() for t in texts]


def distinct(x: np.ndarray) -> np.ndarray:
    x = np.sort(x)
    keep = np.empty(len(x), bool)
    keep[:1] = True
    np.not_equal(x[1:], x[:-1], out=keep[1:])
    return x[keep]


def hashed_sets(texts: list[bytes], k: int) -> tuple[list[np.ndarray], list[bytes]]:
    """Sorted distinct 64-bit hashes of each text's shingles of k words (fewer words: one shingle; none: empty), and a
    128-bit name of each set.

    A shingle's hash is a sum over its places of an odd multiplier times the word's random value: different shingles
    agree with probability 2^-64, whatever letters the words have. The name has two such hashes of every shingle.
    """
    count, value = word_values(texts)
    total = int(count.sum())
    none = np.zeros(0, U64)
    if not total:
        return [none] * len(texts), [b""] * len(texts)
    with np.errstate(over="ignore"):
        lanes = []
        for lane in (0, 1):
            here = np.zeros(max(0, total - k + 1), U64)
            for j in range(k):
                here += value[lane, j : j + len(here)] * PLACES[lane, j]
            lanes.append(mix(here))
        base = (np.cumsum(count) - count).tolist()
        sets, names = [], []
        for b, n in zip(base, count.tolist(), strict=True):
            if not n:
                sets.append(none)
                names.append(b"")
                continue
            both = []
            for lane in (0, 1):
                if n >= k:
                    both.append(distinct(lanes[lane][b : b + n - k + 1]))
                else:
                    both.append(mix(np.array([(value[lane, b : b + n] * PLACES[lane, :n]).sum(dtype=U64)])))
            sets.append(both[0])
            names.append(b"".join(blake2b(x.tobytes(), digest_size=8).digest() for x in both))
    return sets, names


def exact_sets(texts: list[bytes], k: int) -> list[np.ndarray]:
    """Sorted distinct numbers of each text's shingles; within one call, numbers are equal exactly where the words are."""
    words = words_of(texts)
    number: dict[bytes, int] = {}
    count = [len(w) for w in words]
    put = number.setdefault
    ids = np.fromiter((put(w, len(number)) for own in words for w in own), np.int64, sum(count))
    length = max(0, len(ids) - k + 1)
    code, bits, at = ids[:length], max(1, (len(number) - 1).bit_length()), 1
    held = bits
    while at < k:
        if held + bits > 62:  # rank what is there, to make room; a code then has fewer values than words in the call
            code = np.unique(code, return_inverse=True)[1].astype(np.int64)
            held = max(1, (length - 1).bit_length())
        code = (code << bits) | ids[at : at + length]
        held, at = held + bits, at + 1
    short: dict[tuple, int] = {}
    out, b = [], 0
    for own, n in zip(words, count, strict=True):
        if n >= k:
            out.append(distinct(code[b : b + n - k + 1]))
        else:
            out.append(np.array([-1 - short.setdefault(tuple(own), len(short))], np.int64) if n else ids[:0])
        b += n
    return out
