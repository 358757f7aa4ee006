"""Similarity join of word-shingle sets by PartEnum signatures, and the classes its links make.

Sets are cut into bands of about equal size. Two sets of a band (or of neighbouring bands, by the tag of the upper one)
that reach the threshold differ in at most k elements. The domain is dealt into n1 > k div 2 first-level partitions, so
one of them holds at most one difference; there, of three second-level parts at most one differs, so one of the three
subsets of two parts is equal in both. Its hash is the signature: 3 * n1 for a set and tag, and no link is lost.

Signatures of empty parts would meet in one bucket. They are left out for a set that has more than k div 2 partitions with
two non-empty parts (it still shares a filled signature with every partner); the few other sets send them too.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coalval.llm.common import U64, Settled, buckets_for, documents, mix, text_slices, texts_of
from coalval.llm.components import components
from coalval.llm.shingles import exact_sets, hashed_sets
from coalval.shipping import map_arrow

FLUSH = 3 << 20
#: Documents with one signature up to which all their pairs are candidates at once; larger groups go by leaders.
SMALL = 12
#: Members of a block in the filter of large groups.
BLOCK = 256
#: Partitions of the domain that refine large groups one after another, and partners of a document in one task.
LEVELS, CHUNK = 3, 256
#: Mean size of a member's group up to which the pairs of mixed large groups go through the filter at once.
WIDE = 1024
SUBSETS = ((0, 1), (1, 2), (0, 2))
#: Kinds of rows of the signature stage: candidate pair (a, b); equal sets (first, other); member b of large group a; set a
#: with its size and sketch.
PAIR, SAME, MEMBER, SET = 0, 1, 2, 3
RAW = pa.schema([("kind", pa.int32()), ("a", pa.int64()), ("b", pa.int64()), ("n", pa.int64()), ("sketch", pa.binary())])
RAW_FIELDS = "kind int, a long, b long, n long, sketch binary"


@lru_cache(maxsize=None)
def bands(most: int) -> tuple[tuple[int, int], ...]:
    """(lowest, highest) size of each band up to one that holds ``most``."""
    out, low = [], 1
    while not out or out[-1][1] < most:
        high = low if low <= 4 else max(low, -(-low * 3 // 2) - 1)
        out.append((low, high))
        low = high + 1
    return tuple(out)


def tags(size: int, percent: int) -> list[tuple[int, int, int]]:
    """(band, n1, k) for which a set of this size sends signatures: its own band, and the next if a partner may be there."""
    rows = bands(1 << max(4, int(size * 2).bit_length()))
    lows = [low for low, _ in rows]
    own = int(np.searchsorted(lows, size, side="right")) - 1
    out = [own]
    if 100 * size >= percent * rows[own + 1][0]:
        out.append(own + 1)
    done = []
    for band in out:
        k = (100 - percent) * 2 * rows[band][1] // (100 + percent)
        n1 = k // 2 + 1
        done.append((band, n1 + (-(-n1 * 15 // 100) + 1 if k else 0), k))
    return done


def signatures(sets: list[np.ndarray], percent: int, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """(index of the set, signature) of all sets."""
    plan = [(i, *tag) for i, s in enumerate(sets) if len(s) for tag in _tags(len(s), percent)]
    if not plan:
        return np.zeros(0, np.int64), np.zeros(0, U64)
    which, band, n1, k = (np.array(c, np.int64) for c in zip(*plan, strict=True))
    size = np.fromiter((len(sets[i]) for i in which), np.int64, len(which))
    x = mix(np.concatenate([sets[i] for i in which.tolist()]) ^ U64((seed * 2 + 1) * 0xA0761D6478BD642F % (1 << 64)))
    base = np.cumsum(n1) - n1
    row = ((x >> U64(40)) % np.repeat(n1.astype(U64), size)).astype(np.int64) + np.repeat(base, size)
    cell = row * 3 + ((x >> U64(20)) % U64(3)).astype(np.int64)
    total = int(n1.sum())
    y = mix(x)
    low = np.bincount(cell, (y & U64(0xFFFFFFFF)).astype(np.float64), 3 * total).astype(U64)
    high = np.bincount(cell, (y >> U64(32)).astype(np.float64), 3 * total).astype(U64)
    filled = (np.bincount(cell, minlength=3 * total) > 0).reshape(total, 3)
    with np.errstate(over="ignore"):
        part = mix(low + (high << U64(32))).reshape(total, 3)
        part[~filled] = U64(0)
        owner = np.repeat(np.arange(len(which)), n1)
        place = np.arange(total) - base[owner]
        salt = mix((band[owner].astype(U64) << U64(32)) + place.astype(U64) + U64(seed << 56))
        robust = np.bincount(owner, filled.sum(axis=1) >= 2, len(which))
        weak = (robust <= k // 2) & (k > 0)
        docs, sigs = [], []
        whole = k[owner] == 0
        for s, (p, q) in enumerate(SUBSETS):
            send = (filled[:, p] | filled[:, q] | weak[owner]) & ~whole
            at = np.flatnonzero(send)
            sigs.append(mix(part[at, p] * U64(3) + part[at, q] * U64(5) + salt[at] + U64(s)))
            docs.append(which[owner[at]])
        at = np.flatnonzero(whole)
        sigs.append(mix(part[at, 0] * U64(3) + part[at, 1] * U64(5) + part[at, 2] * U64(7) + salt[at]))
        docs.append(which[owner[at]])
    return np.concatenate(docs), np.concatenate(sigs)


@lru_cache(maxsize=100_000)
def _tags(size: int, percent: int) -> tuple[tuple[int, int, int], ...]:
    return tuple(tags(size, percent))


def raw_batch(kind: int, a: np.ndarray, b: np.ndarray, n: np.ndarray | None = None, sketch: list[bytes] | None = None) -> pa.RecordBatch:
    size = len(a)
    more = [pa.nulls(size, pa.int64()), pa.nulls(size, pa.binary())] if n is None else [pa.array(n), pa.array(sketch, pa.binary())]
    return pa.RecordBatch.from_arrays([pa.array(np.full(size, kind, np.int32)), pa.array(np.asarray(a, np.int64)), pa.array(np.asarray(b, np.int64)), *more], schema=RAW)


def parity_sketch(elements: np.ndarray) -> bytes:
    """One bit for each of 2^j >= 2n cells (256 at least): the parity of the elements that fall into it.

    Two sketches differ in no more bits than the sets in elements, and by little less unless the sets are far apart. A
    sketch folds to half its cells by exclusive or.
    """
    cells = 1 << max(8, (2 * len(elements) - 1).bit_length())
    odd = np.bincount((elements >> U64(9)).astype(np.int64) & (cells - 1), minlength=cells) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def unlike(x: bytes, y: bytes) -> int:
    """Bits in which two sketches differ, at the size of the smaller."""
    if len(x) < len(y):
        x, y = y, x
    u, v, cells = int.from_bytes(x, "little"), int.from_bytes(y, "little"), 8 * len(x)
    while cells > 8 * len(y):
        cells //= 2
        u = (u >> cells) ^ (u & ((1 << cells) - 1))
    return (u ^ v).bit_count()


def folded(bits: np.ndarray, words: int) -> np.ndarray:
    """Rows of sketches of 64-bit words, folded to so many words."""
    while bits.shape[1] > words:
        half = bits.shape[1] // 2
        bits = bits[:, :half] ^ bits[:, half:]
    return bits


def groups_of(sig: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Sorted by (signature, document): signatures, documents, and first place and size of each group."""
    order = np.lexsort((doc, sig))
    sig, doc = sig[order], doc[order]
    head = np.flatnonzero(np.concatenate([[True], sig[1:] != sig[:-1]])) if len(sig) else np.zeros(0, np.int64)
    return sig, doc, head, np.diff(head, append=len(sig))


def pack(*columns: np.ndarray) -> bytes:
    head = np.array([len(c) for c in columns], np.int64)
    return zstandard.ZstdCompressor(level=1).compress(b"".join(np.ascontiguousarray(c).tobytes() for c in (head, *columns)))


#: Columns of a blob and their widths: signatures (low bits, document, hot); members of large groups; sets with name, size, and
#: their sketches one after another.
BLOB = ((np.uint32, 1), (np.int64, 1), (np.uint8, 1), (np.int64, 2), (np.int64, 1), (np.uint64, 2), (np.int64, 1), (np.uint32, 1), (np.uint8, 1))


def unpack(blob: bytes) -> list[np.ndarray]:
    raw, at, out = zstandard.ZstdDecompressor().decompress(blob), 8 * len(BLOB), []
    for (kind, width), n in zip(BLOB, np.frombuffer(raw, np.int64, len(BLOB)).tolist(), strict=True):
        x = np.frombuffer(raw, kind, n * width, at)
        out.append(x.reshape(n, width) if width > 1 else x)
        at += x.nbytes
    return out


def candidate_rows(docs: DataFrame, shingle: int, percent: int, seed: int = 0) -> DataFrame:
    """Rows of the signature stage (kinds above), one shuffle of blobs. ``seed`` deals the domain anew.

    Before it, equal sets of a flush collapse into the smallest id, and a signature that many sets of a flush share
    sends one of them; the others are reported as members of a large group at once. So a bucket gets a signature that
    a third of all rows share no more than once from a flush.
    """
    buckets = buckets_for(docs, 4, text="body")

    def forward(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = np.asarray(batch.column(0)).astype(np.int64)
            for start, stop in text_slices(batch, batch.schema.names[1], FLUSH):
                order = np.argsort(ids[start:stop], kind="stable")
                own = ids[start:stop][order]
                texts = texts_of(batch, batch.schema.names[1], start, stop)
                sets, names = hashed_sets([texts[i] for i in order], shingle)
                size_of = np.fromiter(map(len, sets), np.int64, len(sets))
                sketch = [parity_sketch(x) for x in sets]
                # the name of an empty set is its id, so that no two are equal
                name = np.frombuffer(b"".join(x or int(i).to_bytes(16, "little", signed=True) for x, i in zip(names, own.tolist(), strict=True)), U64).reshape(-1, 2)
                first: dict[bytes, int] = {}
                for i, x in enumerate(names):
                    if x and first.setdefault(x, i) != i:
                        sets[i] = sets[i][:0]
                at, sig = signatures(sets, percent, seed)
                sig, doc, head, size = groups_of(sig, own[at])
                hot = np.zeros(len(sig), bool)
                keep = np.ones(len(sig), bool)
                members = [np.zeros((0, 2), np.int64)]
                for g in np.flatnonzero(size > SMALL).tolist():
                    a, n = head[g], size[g]
                    members.append(np.stack([short(sig[a + 1 : a + n] & U64(0xFFFFFFFF), (sig[a + 1 : a + n] >> U64(32)) % U64(buckets)), doc[a + 1 : a + n]], axis=1))
                    keep[a + 1 : a + n] = False
                    hot[a] = True
                sig, doc, hot = sig[keep], doc[keep], hot[keep]
                bucket = ((sig >> U64(32)) % U64(buckets)).astype(np.int64)
                by = np.lexsort((doc, bucket))
                goal = (name[:, 0] % U64(buckets)).astype(np.int64)  # equal sets meet in the bucket of their name
                by_goal = np.argsort(goal, kind="stable")
                keys = np.unique(np.concatenate([bucket, goal]))
                lo, hi = (np.searchsorted(bucket[by], keys, side=side) for side in ("left", "right"))
                lo2, hi2 = (np.searchsorted(goal[by_goal], keys, side=side) for side in ("left", "right"))
                # members of large groups have their group's name, so they may travel with any bucket
                share = np.array_split(np.concatenate(members), max(1, len(keys)))
                blobs = []
                for i in range(len(keys)):
                    x, y = by[lo[i] : hi[i]], by_goal[lo2[i] : hi2[i]]
                    mine = [sketch[j] for j in y.tolist()]
                    length = np.fromiter(map(len, mine), np.uint32, len(mine))
                    blobs.append(pack(sig[x].astype(np.uint32), np.diff(doc[x], prepend=0), hot[x].astype(np.uint8), share[i], own[y], name[y], size_of[y], length, np.frombuffer(b"".join(mine), np.uint8)))
                yield pa.RecordBatch.from_arrays([pa.array(keys.astype(np.int32)), pa.array(blobs, pa.binary())], names=["bucket", "blob"])

    def backward(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[bytes]] = {}
        for batch in batches:
            for key, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                held.setdefault(key, []).append(blob)
        for key in list(held):
            parts = [unpack(x) for x in held.pop(key)]
            for p in parts:
                if len(p[3]):
                    yield raw_batch(MEMBER, p[3][:, 0], p[3][:, 1])
            own, name, n, length, bits = (np.concatenate([p[c] for p in parts]) for c in (4, 5, 6, 7, 8))
            stop, bits = np.cumsum(length.astype(np.int64)), bits.tobytes()
            sketch = [bits[j - i : j] for i, j in zip(length.tolist(), stop.tolist(), strict=True)]
            order = np.lexsort((own, name[:, 1], name[:, 0]))
            own, name, n, sketch = own[order], name[order], n[order], [sketch[i] for i in order.tolist()]
            lead = np.maximum.accumulate(np.where(np.concatenate([[True], (name[1:] != name[:-1]).any(axis=1)]), np.arange(len(own)), 0)) if len(own) else order
            for i in range(0, len(own), 10_000):
                yield raw_batch(SET, own[i : i + 10_000], own[lead[i : i + 10_000]], n[i : i + 10_000], sketch[i : i + 10_000])
            late = np.flatnonzero(own[lead] != own)
            if len(late):
                yield raw_batch(SAME, own[lead[late]], own[late])
            sig, hot = (np.concatenate([p[c] for p in parts]) for c in (0, 2))
            doc = np.concatenate([np.cumsum(p[1]) for p in parts])
            order = np.lexsort((doc, sig))
            sig, doc, hot = sig[order], doc[order], hot[order]
            if not len(sig):
                continue
            head = np.flatnonzero(np.concatenate([[True], sig[1:] != sig[:-1]]))
            size = np.diff(head, append=len(sig))
            large = np.repeat((size > SMALL) | (np.maximum.reduceat(hot, head) > 0), size)
            if large.any():
                yield raw_batch(MEMBER, short(sig[large].astype(U64), U64(key)), doc[large])
            a, b = [], []
            for gap in range(1, SMALL):
                ok = np.flatnonzero(~large[: len(sig) - gap] & (sig[gap:] == sig[:-gap]))
                if not len(ok):
                    break
                a.append(doc[ok])
                b.append(doc[ok + gap])
            if a:
                pairs = np.unique(np.stack([np.concatenate(a), np.concatenate(b)], axis=1), axis=0)
                pairs = pairs[pairs[:, 0] < pairs[:, 1]]
                if len(pairs):
                    yield raw_batch(PAIR, pairs[:, 0], pairs[:, 1])

    blobs = map_arrow(docs, forward, "bucket int, blob binary")
    return map_arrow(blobs.repartition(buckets, "bucket"), backward, RAW_FIELDS)


def short(low: np.ndarray, bucket: np.ndarray) -> np.ndarray:
    """The name of a group: its bucket and the 32 bits of the signature that the bucket tells apart."""
    return ((bucket.astype(U64) << U64(32)) | low).view(np.int64)


def linked(docs: DataFrame, pairs: DataFrame, shingle: int, percent: int) -> DataFrame:
    """The pairs (a, b) whose sets, compared by their words, reach the threshold.

    The text of b goes to each of its pairs, that of a once to each CHUNK of its partners; rows are sorted, so a task
    reads a first and then its partners, a few MB at once.
    """
    parts = pairs.groupBy("a").agg(F.expr(f"CAST(ceil(count(1) / {CHUNK}) AS int)").alias("chunks"))
    dealt = pairs.join(parts, "a").select("a", "b", F.expr("CAST(pmod(xxhash64(b), chunks) AS int)").alias("chunk"))
    heads = dealt.select("a", "chunk").distinct().join(docs.select(F.col("id").alias("a"), "body"), "a").select("a", F.lit(None).cast("long").alias("b"), "chunk", "body")
    rows = dealt.join(docs.select(F.col("id").alias("b"), "body"), "b").select("a", "b", "chunk", "body").unionByName(heads)

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, first = None, []  # the group that is open and the texts of its a (several only if ids repeat)
        for batch in batches:
            a, chunk = (np.asarray(batch.column(c)).tolist() for c in ("a", "chunk"))
            b = batch.column("b").to_pylist()
            for start, stop in text_slices(batch, "body", FLUSH):
                texts = [*first, *texts_of(batch, "body", start, stop)]
                sets = exact_sets(texts, shingle)
                mine, out, texts_at = list(range(len(first))), [], len(first) - start
                for i in range(start, stop):
                    if (a[i], chunk[i]) != key:
                        key, mine = (a[i], chunk[i]), []
                    if b[i] is None:
                        mine.append(i + texts_at)
                        continue
                    t = sets[i + texts_at]
                    for s in (sets[j] for j in mine):
                        both = len(np.intersect1d(s, t, assume_unique=True))
                        if both and 100 * both >= percent * (len(s) + len(t) - both):
                            out.append((a[i], b[i]))
                            break
                first = [texts[j] for j in mine]
                x = np.array(out, np.int64).reshape(-1, 2)
                yield pa.RecordBatch.from_arrays([pa.array(x[:, 0]), pa.array(x[:, 1])], names=["a", "b"])

    count = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), buckets_for(docs, 2, text="body"))
    return map_arrow(rows.repartition(count, "a", "chunk").sortWithinPartitions("a", "chunk", F.col("b").asc_nulls_first()), judge, "a long, b long")


def near_pairs(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) that sizes and sketches don't exclude: no text moves for the others. A link's sets differ in at most
    (100 - percent) / (100 + percent) of both sizes."""
    a, b = (sets.select(F.col("id").alias(c), F.col("n").alias(f"n{c}"), F.col("sketch").alias(f"s{c}")) for c in ("a", "b"))
    rows = pairs.join(a, "a").join(b, "b").where(f"nb > 0 AND 100 * least(na, nb) >= {percent} * greatest(na, nb)").select("a", "b", F.expr("na + nb").alias("both"), "sa", "sb")

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y, both = (batch.column(c).to_pylist() for c in ("sa", "sb", "both"))
            ok = [(100 + percent) * unlike(u, v) <= (100 - percent) * m for u, v, m in zip(x, y, both, strict=True)]
            yield batch.filter(pa.array(ok, pa.bool_())).select(["a", "b"])

    return map_arrow(rows, keep, "a long, b long")


def close_pairs(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of one group and different classes that the filter of ``near_pairs`` leaves.

    A group is dealt into blocks of about BLOCK members; each two blocks meet in a task of their own, so no task holds a
    group. Only the pairs that the filter leaves are made.
    """
    sizes = members.groupBy("sig").agg(F.count(F.lit(1)).alias("m"))
    rows = members.select("sig", "id", "root").join(sizes, "sig").join(sets, "id")
    rows = rows.withColumn("blocks", F.ceil(F.col("m") / BLOCK).cast("int")).withColumn("own", F.expr("CAST(pmod(xxhash64(id), blocks) AS int)"))
    rows = rows.withColumn("other", F.explode(F.expr("sequence(0, blocks - 1)"))).select(F.xxhash64("sig", F.least("own", "other"), F.greatest("own", "other")).alias("task"), "id", "root", F.expr("own <= other").alias("lower"), F.expr("own = other").alias("same"), "n", "sketch")

    def tasks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None
        for batch in batches:
            table = pa.Table.from_batches([batch])
            held = table if held is None else pa.concat_tables([held, table])
            key = np.asarray(held.column("task"))
            ready = int(np.searchsorted(key, key[-1])) if len(key) else 0  # the last task may go on
            if ready:
                yield from meet(held.slice(0, ready))
                held = held.slice(ready).combine_chunks()
        if held is not None and held.num_rows:
            yield from meet(held)

    def meet(table: pa.Table) -> Iterator[pa.RecordBatch]:
        key, ids, root, n, lower, same = (np.asarray(table.column(c)) for c in ("task", "id", "root", "n", "lower", "same"))
        sketch = table.column("sketch").to_pylist()
        length = np.fromiter(map(len, sketch), np.int64, len(sketch))
        heads = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        out = []
        for a, b in zip(heads.tolist(), [*heads[1:].tolist(), len(key)], strict=True):
            x = np.flatnonzero(lower[a:b]) + a
            y = x if same[a] else np.flatnonzero(~lower[a:b]) + a
            if not len(x) or not len(y) or (root[x[0]] == root[x]).all() and (root[y] == root[x[0]]).all():
                continue
            for large in np.unique(length[a:b]).tolist():  # sizes of links differ by a fifth at most, so sketches by one fold
                for u, v in ((x[length[x] == large], y[length[y] == large]), (x[length[x] == large], y[2 * length[y] == large]), (x[2 * length[x] == large], y[length[y] == large])):
                    if not len(u) or not len(v):
                        continue
                    small = min(length[u[0]], length[v[0]]) // 8
                    p, q = (folded(np.frombuffer(b"".join([sketch[j] for j in z.tolist()]), U64).reshape(len(z), -1), small) for z in (u, v))
                    for k in range(0, len(u), 32):
                        w = u[k : k + 32]
                        gap = np.bitwise_count(p[k : k + 32, None, :] ^ q[None, :, :]).sum(axis=2, dtype=np.int64)
                        m, o = n[w][:, None], n[v][None, :]
                        ok = ((100 + percent) * gap <= (100 - percent) * (m + o)) & (100 * np.minimum(m, o) >= percent * np.maximum(m, o)) & (root[w][:, None] != root[v][None, :])
                        i, j = np.nonzero(ok)
                        if len(i):
                            e, f = ids[w[i]], ids[v[j]]
                            out.append(np.stack([np.minimum(e, f), np.maximum(e, f)], axis=1))
        if out:
            pairs = np.unique(np.concatenate(out), axis=0)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], names=["a", "b"])

    count = max(int(members.sparkSession.conf.get("spark.sql.shuffle.partitions")), buckets_for(members, 8, text="root"))
    dealt = rows.repartition(count, "task").sortWithinPartitions("task")
    return map_arrow(dealt, tasks, "a long, b long").distinct()


def apart(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """The pairs whose ends are in different classes so far."""
    a, b = (classes.select(F.col("id").alias(c), F.col("root").alias(f"r{c}")) for c in ("a", "b"))
    out = pairs.join(a, "a", "left").join(b, "b", "left")
    return out.where(F.coalesce("ra", "a") != F.coalesce("rb", "b")).select("a", "b")


def leaders(member: DataFrame) -> DataFrame:
    """Pairs (a, b) of each large group's leader and another: the leader is the member with most memberships."""
    ranked = member.join(member.groupBy("id").agg(F.count(F.lit(1)).alias("degree")), "id")
    lead = ranked.groupBy("sig").agg((-F.max(F.struct("degree", -F.col("id"))).getField("col2")).alias("lead"))
    return member.join(lead, "sig").where("id <> lead").select(F.least("id", "lead").alias("a"), F.greatest("id", "lead").alias("b"))


def mixed(member: DataFrame, classes: DataFrame) -> DataFrame:
    """(sig, id, root): the members of groups that hold several classes."""
    named = member.join(classes, "id", "left").select("sig", "id", F.coalesce("root", "id").alias("root"))
    several = named.groupBy("sig").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low < high").select("sig")
    return named.join(several, "sig").select("sig", "id", "root")


def united(keep: Settled, near: DataFrame, pairs: DataFrame, shingle: int, percent: int, links: DataFrame, classes: DataFrame, first: bool = False) -> tuple[DataFrame, DataFrame]:
    """Links and classes with those that the pairs add; ``first``: the links have no classes yet."""
    found = None if pairs.isEmpty() else keep(linked(near, pairs, shingle, percent).distinct())
    if found is None or found.isEmpty():
        return links, components(links) if first else classes
    links = keep(found.unionByName(links), found, links)
    return links, components(links)


def similarity_classes(docs: DataFrame, shingle: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text", levels: int = LEVELS) -> DataFrame:
    """One row per document: id, n_shingles, component_id (the smallest id reachable by links, itself included).

    Candidate pairs that neither sizes nor sketches exclude are judged by their words, in two steps: first one partner for
    each document and the leader for each large group, which unites most classes; then the pairs that are still in
    different classes. Of equal sets the smallest id stands for all. Large groups that still hold several classes are dealt
    anew: their documents get signatures by another partition of the domain (any link shares one there too), up to
    ``levels`` times, while they are wide and that halves them. Pairs of groups that stay large and mixed go through the filter in
    blocks (``close_pairs``). No link is lost.

    Null, empty and blank texts have no shingle and no link. Equal texts share a class. Rows without id have their
    n_shingles, no class (null) and no link. Rows that share an id share a class, and have the links of each. An empty
    table gives an empty result. Other columns of ``docs`` are not read.
    """
    every = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("body"))
    docs = every.where("id IS NOT NULL")
    keep = Settled(docs.sparkSession)
    raw = keep(candidate_rows(docs, shingle, percent), heavy=True)
    sets = raw.where(F.col("kind") == SET).select(F.col("a").alias("id"), "n", "sketch")
    links = keep(raw.where(F.col("kind") == SAME).select("a", "b").distinct())
    alone = links.select(F.col("b").alias("id")).distinct()  # not the first of its equals
    classes = links.select(F.col("b").alias("id"), F.col("a").alias("root")).groupBy("id").agg(F.min("root").alias("root"))
    near, left, rows = None, None, raw
    for level in range(levels):
        pairs = rows.where(F.col("kind") == PAIR).select("a", "b").distinct()
        member = rows.where(F.col("kind") == MEMBER).select(F.col("a").alias("sig"), F.col("b").alias("id")).distinct()
        if not level:
            for end in ("a", "b"):
                pairs = pairs.join(alone.withColumnRenamed("id", end), end, "left_anti")
            member = member.join(alone, "id", "left_anti").select("sig", "id")
        else:  # what is one class by now is done
            pairs, member = apart(pairs, classes), mixed(member, classes).select("sig", "id")
        member = keep(member)
        pairs = keep(near_pairs(pairs.select("a", "b"), sets, percent))
        spread = pairs.groupBy("b").agg(F.min("a").alias("a")).select("a", "b")
        large = not member.isEmpty()
        if large:
            star = leaders(member).distinct()
            spread = spread.unionByName(near_pairs(apart(star, classes) if level else star, sets, percent)).distinct()
        spread = keep(spread)
        if near is None:
            named = pairs.select(F.col("a").alias("id")).union(pairs.select("b")).union(member.select("id")).distinct()
            near = keep(docs.join(named, "id", "left_semi"), heavy=True)  # whole texts move once
        links, classes = united(keep, near, spread, shingle, percent, links, classes, not level)
        rest = keep(apart(pairs.join(spread, ["a", "b"], "left_anti"), classes), pairs, spread)
        links, classes = united(keep, near, rest, shingle, percent, links, classes)
        keep.drop(rest)
        if not large:
            break
        led = keep(mixed(member, classes), member)
        if led.isEmpty():
            break
        sizes = led.groupBy("sig").agg(F.count(F.lit(1)).alias("m")).agg(F.sum("m"), F.sum(F.col("m") * F.col("m"))).first()
        before, left = left, sizes[1] / sizes[0]
        if left > WIDE and level < levels - 1 and (before is None or 2 * left <= before):
            rows = keep(candidate_rows(near.join(led.select("id").distinct(), "id", "left_semi"), shingle, percent, level + 1), led, heavy=True)
            continue
        rest = keep(close_pairs(led, sets, percent), led)
        links, classes = united(keep, near, rest, shingle, percent, links, classes)
        keep.drop(rest)
        break
    keep.drop(near)
    out = sets.select("id", F.col("n").alias("n_shingles")).join(classes, "id", "left")
    out = out.select(F.col("id").alias(id_col), "n_shingles", F.coalesce("root", "id").alias("component_id"))
    if not every.schema["id"].nullable:
        return out
    return out.unionByName(counts(every.where("id IS NULL"), shingle).select(F.lit(None).cast("long").alias(id_col), "n_shingles", F.lit(None).cast("long").alias("component_id")))


def counts(docs: DataFrame, shingle: int) -> DataFrame:
    """n_shingles of each row."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start, stop in text_slices(batch, "body", FLUSH):
                yield pa.RecordBatch.from_arrays([pa.array([len(s) for s in hashed_sets(texts_of(batch, "body", start, stop), shingle)[0]], pa.int64())], names=["n_shingles"])

    return map_arrow(docs.select("body"), count, "n_shingles long")


def keep_first(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """One document of each class stays: the one with the smallest id, with all its columns. Rows without id stay, and so
    do all rows of the smallest id."""
    gone = similarity_classes(docs, id_col=id_col, text_col=text_col, **how).where(F.col("component_id") != F.col(id_col)).select(id_col).distinct()
    return docs.join(gone, id_col, "left_anti").select(*docs.columns)


def op8_partenum_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similarity_classes(documents(spark, sf_dir))
