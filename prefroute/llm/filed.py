"""Trigram counts kept in files of the shared folder, and scores from them.

Counting: a task counts the trigrams of some texts and sends each bucket, by the middle word, one packed message. A bucket then
holds all that its words need: the trigrams (u, v, w), what follows a pair (u, v), in how many contexts a pair (v, w) is seen and
what follows v. In how many contexts a word is seen is summed by the last word. Only the counts of counts come to the driver.

Scoring: a task takes some texts through the files of one bucket after the other, so that neither texts nor tables are moved or
broadcast and a task holds one bucket. Each group of `CHUNK` words reads all files once: reading grows with the words times the
tables, so beyond `MAX_ROWS` trigrams, or where tasks cannot open the shared folder, the caller takes joins by shuffle.
"""

from __future__ import annotations

import math
import pickle
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefroute import session
from prefroute.session import shared_dir

from .common import map_arrow, struct

PIECE, CHUNK, MAX_ROWS = 2_000_000, 2_000_000, 300_000_000
BUCKET_WORDS = 1 << 20
SEED = 42
# fixed values: the multipliers of XXH64
_P1, _P2, _P3, _P4, _P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def chained(values: np.ndarray, seed: np.ndarray | int) -> np.ndarray:
    """XXH64 of 64-bit values after a seed: the hash that the tables are keyed by, one column at a time."""
    turn = lambda x, k: (x << np.uint64(k)) | (x >> np.uint64(64 - k))
    h = (np.uint64(seed) if isinstance(seed, int) else seed) + _P5 + np.uint64(8)
    h = turn(h ^ (turn(values * _P2, 31) * _P1), 27) * _P1 + _P4
    h = (h ^ (h >> np.uint64(33))) * _P2
    h = (h ^ (h >> np.uint64(29))) * _P3
    return h ^ (h >> np.uint64(32))


def discounts(n: list[float]) -> tuple[float, float, float]:
    """Modified Kneser-Ney discounts from the counts of counts one to four."""
    y = n[0] / (n[0] + 2 * n[1]) if n[0] else 0.5
    out = []
    for k in (1, 2, 3):
        d = k - (k + 1) * y * n[k] / n[k - 1] if n[k - 1] else k * 0.5
        out.append(min(max(d, 0.05), k - 0.05 * k))
    return tuple(out)


def packed(*arrays: np.ndarray) -> bytes:
    """Arrays, compressed byte by byte of their values; ascending 64-bit keys as differences."""
    out = []
    for a in arrays:
        steps = a.dtype == np.uint64
        a = np.diff(a, prepend=np.uint64(0)) if steps else a.astype(np.min_scalar_type(int(a.max(initial=0))))
        raw = np.ascontiguousarray(a.view(np.uint8).reshape(len(a), a.itemsize).T).tobytes()
        out.append((a.dtype.str, len(a), steps, len(raw), pa.Codec("zstd").compress(raw, asbytes=True) if raw else b""))
    return pickle.dumps(out)


def unpacked(blob: bytes) -> list[np.ndarray]:
    out = []
    for kind, n, steps, size, raw in pickle.loads(blob):
        flat = np.frombuffer(pa.Codec("zstd").decompress(raw, size) if size else b"", np.uint8)
        a = np.ascontiguousarray(flat.reshape(np.dtype(kind).itemsize, n).T).view(kind).reshape(n)
        out.append(np.cumsum(a, dtype=np.uint64) if steps else a.astype(np.int64))
    return out


def windows(lists: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Word hashes, the places of words that have two before them in their text, and the number of words of each text."""
    ends = lists.offsets.to_numpy().astype(np.int64)
    h = lists.values.to_numpy()[ends[0] : ends[-1]].view(np.uint64)
    ends -= ends[0]
    real = np.ones(len(h), dtype=bool)
    real[ends[:-1]] = real[ends[:-1] + 1] = False  # the two marks before a text are only context
    return h, np.flatnonzero(real), np.diff(ends) - 2


def counted(v: np.ndarray, u: np.ndarray, w: np.ndarray, c: np.ndarray | None = None) -> tuple[np.ndarray, ...]:
    """Different (v, u, w) in this order, and the sum of c, or how often they occur."""
    heads, i = np.unique(v, return_inverse=True)
    words, j = np.unique(np.concatenate([u, w]), return_inverse=True)
    if len(heads) * len(words) ** 2 < 2**63:
        key = (i * len(words) + j[: len(u)]) * len(words) + j[len(u) :]
        by = np.argsort(key)
        new = np.flatnonzero(np.diff(key[by], prepend=-1))
    else:
        by = np.lexsort((w, u, v))
        new = np.flatnonzero(np.concatenate(([True], (np.diff(v[by]) != 0) | (np.diff(u[by]) != 0) | (np.diff(w[by]) != 0))))
    first = by[new]
    sums = np.add.reduceat(c[by], new) if c is not None and len(new) else np.diff(np.append(new, len(by)))
    return v[first], u[first], w[first], sums


def message(v: np.ndarray, u: np.ndarray, w: np.ndarray, c: np.ndarray) -> bytes:
    words, at = np.unique(np.concatenate([v, u, w]), return_inverse=True)
    n = len(v)
    return packed(words, np.diff(at[:n], prepend=0), at[n : 2 * n], at[2 * n :], c)  # v ascends


def told(blob: bytes) -> tuple[np.ndarray, ...]:
    words, v, u, w, c = unpacked(blob)
    return words[np.cumsum(v)], words[u], words[w], c


def bucket_of(words: np.ndarray, bits: int) -> np.ndarray:
    return (words >> np.uint64(64 - bits)).astype(np.int64)


def _messages(bits: int):
    def step(batches):
        held, size = [], 0

        def sent():
            u, v, w = (np.concatenate(x) for x in zip(*held, strict=True))
            for at in range(0, len(w), PIECE):
                cut = slice(at, at + PIECE)
                v1, u1, w1, c1 = counted(v[cut], u[cut], w[cut])
                own = bucket_of(v1, bits)
                starts = np.flatnonzero(np.diff(own, prepend=-1))
                for a, b in zip(starts.tolist(), [*starts[1:].tolist(), len(own)], strict=True):
                    yield {"bucket": [int(own[a])], "blob": [message(v1[a:b], u1[a:b], w1[a:b], c1[a:b])]}

        for batch in batches:
            h, at, _ = windows(batch.column(0))
            if len(at):
                held.append((h[at - 2], h[at - 1], h[at]))
                size += len(at)
            if size >= PIECE:
                yield from sent()
                held, size = [], 0
        if held:
            yield from sent()

    return step


def counts_of_counts(c: np.ndarray) -> list[int]:
    """How many are one, two, three, four; how many there are; their sum."""
    return [*np.bincount(np.minimum(c, 5), minlength=6)[1:5].tolist(), len(c), int(c.sum())]


def followers(keys: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, ...]:
    """Different keys in order; the sum of the counts of each, and how many are one, two, and more."""
    by = np.argsort(keys, kind="stable")
    k, c = keys[by], c[by]
    new = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1])))
    return k[new], *(np.add.reduceat(x.astype(np.int64), new) for x in (c, c == 1, c == 2, c > 2))


def _merged(bits: int):
    kind = pa.schema([("part", pa.string()), ("bucket", pa.int32()), ("to", pa.int32()), ("blob", pa.binary()), ("seen", pa.list_(pa.int64()))])

    def step(table: pa.Table) -> pa.Table:
        bucket = table.column("bucket")[0].as_py()
        v, u, w, c = counted(*(np.concatenate(x) for x in zip(*(told(b.as_py()) for b in table.column("blob")), strict=True)))
        tri = chained(w, chained(v, chained(u, SEED)))
        by = np.argsort(tri)
        pv, _, pw, n = counted(v, np.zeros(len(v), np.uint64), w)  # in how many contexts (v, w) is seen
        pairs = chained(pw, chained(pv, SEED))
        order = np.argsort(pairs)
        blob = packed(tri[by], c[by], *followers(chained(v, chained(u, SEED)), c), pairs[order], n[order], *followers(pv, n))
        rows = [("counts", bucket, bucket, blob, counts_of_counts(c) + counts_of_counts(n))]
        words, contexts = np.unique(pw, return_counts=True)
        to = bucket_of(words, bits)
        starts = np.flatnonzero(np.diff(to, prepend=-1))
        rows += [("words", bucket, int(to[a]), packed(words[a:b], contexts[a:b]), None) for a, b in zip(starts.tolist(), [*starts[1:].tolist(), len(to)], strict=True)]
        return pa.Table.from_arrays([pa.array(x, type=f.type) for x, f in zip(zip(*rows, strict=True), kind, strict=True)], schema=kind)

    return step


def _summed(table: pa.Table) -> pa.Table:
    words, n = (np.concatenate(x) for x in zip(*(unpacked(b.as_py()) for b in table.column("blob")), strict=True))
    words, n, *_ = followers(words, n)
    kind = pa.schema([("bucket", pa.int32()), ("blob", pa.binary()), ("seen", pa.list_(pa.int64()))])
    return pa.Table.from_pydict({"bucket": [table.column("to")[0].as_py()], "blob": [packed(words, n)], "seen": [counts_of_counts(n)]}, schema=kind)


def _paths(table: DataFrame) -> dict[int, str]:
    return {r.bucket: r.path for r in table.select("bucket", F.col("_metadata.file_path").alias("path")).collect()}


def opened(path: str) -> list[np.ndarray]:
    with session.opened(path) as f:
        return unpacked(pq.ParquetFile(f).read(["blob"]).column(0)[0].as_py())


def found(keys: np.ndarray, asked: np.ndarray, *columns: np.ndarray) -> list[np.ndarray]:
    """The columns at each asked key, zero where it is missing."""
    at = np.minimum(np.searchsorted(keys, asked), len(keys) - 1)
    there = keys[at] == asked
    return [np.where(there, x[at], 0) for x in columns]


class Filed:
    """The paths of the buckets and the counts of counts."""

    def __init__(self, tables: dict[int, str], words: dict[int, str], seen: list[list[int]], bits: int):
        self.tables, self.words, self.bits = tables, words, bits
        self.rows = seen[0][4]
        self.cut = [np.array([0.0, *discounts([float(x) for x in s[:4]])]) for s in seen]
        n1, n2, _, _, different, total = seen[2]
        self.total = total
        left = float(np.dot(self.cut[2][1:], [n1, n2, different - n1 - n2]))
        self.least = left / total / (different + 1)  # the probability of an unknown word
        self.unknown = math.log(self.least)

    def _share(self, c: np.ndarray, order: int) -> np.ndarray:
        return c - self.cut[order][np.minimum(c, 3)]

    def _mixed(self, c, order, sums, one, two, more, below):
        """The discounted share of a count plus what its context leaves to the order below; an unseen context leaves all."""
        d = self.cut[order]
        known = sums > 0
        total = np.where(known, sums, 1)
        return np.where(known, (self._share(c, order) + (d[1] * one + d[2] * two + d[3] * more) * below) / total, below)

    def logs(self, u: np.ndarray, v: np.ndarray, w: np.ndarray) -> np.ndarray:
        """Log-probability of each w after u, v."""
        p = np.empty(len(w))
        for paths, by_word in ((self.words, w), (self.tables, v)):
            own = bucket_of(by_word, self.bits)
            order = np.argsort(own.astype(np.uint16), kind="stable")
            ends = np.cumsum(np.bincount(own, minlength=1 << self.bits)).tolist()
            for bucket, (a, b) in enumerate(zip([0, *ends[:-1]], ends, strict=True)):
                if a == b:
                    continue
                i = order[a:b]
                if by_word is w:
                    p[i] = self.least
                    if bucket in paths:
                        (c,) = found(*(lambda k, n: (k, w[i], n))(*opened(paths[bucket])))  # noqa: B023
                        p[i] += self._share(c, 2) / self.total
                elif bucket in paths:
                    tri, c3, pairs, s3, one3, two3, more3, seen, c2, heads, s2, one2, two2, more2 = opened(paths[bucket])
                    before = chained(v[i], chained(u[i], SEED))
                    p2 = self._mixed(*found(seen, chained(w[i], chained(v[i], SEED)), c2), 1, *found(heads, v[i], s2, one2, two2, more2), p[i])
                    p[i] = self._mixed(*found(tri, chained(w[i], before), c3), 0, *found(pairs, before, s3, one3, two3, more3), p2)
        return np.log(p)

    def score(self, lists: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Words, mean negative log-likelihood and spread of each list of word hashes after two start marks."""
        h, at, n = windows(lists)
        lp = np.concatenate([self.logs(h[w - 2], h[w - 1], h[w]) for k in range(0, len(at), CHUNK) for w in (at[k : k + CHUNK],)] or [np.zeros(0)])
        starts = np.cumsum(n) - n
        sums, squares = (np.add.reduceat(np.append(x, 0.0), starts) if len(starts) else np.zeros(0) for x in (lp, lp * lp))
        with np.errstate(invalid="ignore", divide="ignore"):
            mean = np.where(n > 0, -sums / n, np.nan)
            spread = np.sqrt(np.maximum(0.0, squares / n - mean * mean))
        return n, mean, np.where(n > 0, spread, np.nan)


def fit(training: DataFrame, chars: int) -> Filed | None:
    """training: h (word hashes after two start marks), whose texts have about `chars` characters, which sets the buckets."""
    spark = training.sparkSession
    bits = min(12, max(4, math.ceil(math.log2(max(1, chars / 6 / BUCKET_WORDS)))))
    path = f"{shared_dir(spark)}/counts-{uuid.uuid4().hex}"
    sent = map_arrow(training.select("h"), struct(bucket="int", blob="binary"), _messages(bits))
    merged = sent.repartition(1 << bits, "bucket").groupBy("bucket").applyInArrow(_merged(bits), "part string, bucket int, to int, blob binary, seen array<bigint>")
    merged.write.option("compression", "uncompressed").partitionBy("part", "bucket").parquet(path)
    told_all = spark.read.schema("to int, blob binary, seen array<bigint>, part string, bucket int").parquet(path)
    tables = told_all.where("part = 'counts'")
    each = [r.seen for r in tables.select("seen").collect()]
    if not each:
        return None
    named = f"{shared_dir(spark)}/words-{uuid.uuid4().hex}"
    words = told_all.where("part = 'words'").select("to", "blob").repartition(1 << bits, "to").groupBy("to").applyInArrow(_summed, "bucket int, blob binary, seen array<bigint>")
    words.write.option("compression", "uncompressed").partitionBy("bucket").parquet(named)
    words = spark.read.schema("blob binary, seen array<bigint>, bucket int").parquet(named)
    both = np.sum(each, axis=0).tolist()
    seen = [both[:6], both[6:], np.sum([r.seen for r in words.select("seen").collect()], axis=0).tolist()]
    return Filed(_paths(tables), _paths(words), seen, bits)
