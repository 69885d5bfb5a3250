"""Substring dedup over windows of words, partitioned by super-k-mers.

A window is `width` consecutive words. Its minimiser is the smallest hash of two neighbouring words in it. Consecutive
windows that share a minimiser form a super-k-mer, which travels as one packed string to the bucket of its minimiser;
equal windows have equal minimisers, so they meet in one bucket. There, windows are hashed by prefix sums and sorted, and
runs of equal hashes are compared string by string, so the count is exact.

Word pairs that are frequent in a bounded sample of documents are ordered last as minimisers, so that text around a
common phrase goes by its rarer words and no bucket grows with the phrase. The sample decides where a window goes,
never what is found.

Copies do not pile up in a bucket: a map task keeps one record for equal super-k-mers, that of the smallest document,
and knows without a shuffle that all windows of the others are repeats. A task holds at most `flush_bytes` of them.

A row is known by its doc_id where that is unique; where it is null or repeated, by a 64-bit hash of its text as well.

A window is a repeat if it also starts in a document of a smaller doc_id. Defined results: null text has no words; a
null doc_id is larger than all others and no null is smaller than another; rows of one doc_id are one document in
this sense, each with a result row of its own; texts under `width` words lose nothing.
"""

from __future__ import annotations

import hashlib
import math
import pickle

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefroute.session import materialise

from .common import map_arrow, struct, text_of, whole_rows

WIDTH, PAIR = 13, 2
NO_ID = 2**63 - 1
BUCKET_BYTES = 1_500_000
MAX_REPEATED = 1_000_000
SAMPLE_BYTES, MAX_COMMON, KNOWN_ROWS = 32_000_000, 100_000, 50_000
_A, _B, _C = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0xD6E8FEB86659FD93))  # fixed values: odd multipliers


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * _C
    return x ^ (x >> np.uint64(29))


class Rolling:
    """A polynomial over byte values modulo 2^64, whose prefix sums give the hash of any range of a text at once."""

    BASE = 0x9E3779B97F4A7C15

    def __init__(self):
        self.values = mixed(np.arange(1, 257, dtype=np.uint64) * _A)
        self.powers = self.inverse = np.zeros(0, np.uint64)

    def _grow(self, n: int) -> None:
        if n > len(self.powers):
            n, made = max(n, 1 << 16, min(2 * n, 1 << 21)), []
            for base in (self.BASE, pow(self.BASE, -1, 2**64)):
                steps = np.full(n, base, np.uint64)
                steps[0] = 1
                made.append(np.multiply.accumulate(steps))
            self.powers, self.inverse = made

    def _sums(self, raw: bytes) -> tuple[np.ndarray, np.ndarray]:
        codes = np.frombuffer(raw, np.uint8)
        self._grow(len(codes) + 1)
        sums = np.zeros(len(codes) + 1, np.uint64)
        np.cumsum(self.values[codes] * self.powers[: len(codes)], out=sums[1:])
        return codes, sums

    def words(self, flat: bytes) -> tuple[np.ndarray, np.ndarray]:
        """(hash, end) of words that single blanks part."""
        parts = []
        for at, piece in _pieces(flat + b" ", b" "):
            codes, sums = self._sums(piece)
            ends = np.flatnonzero(codes == 32)
            starts = np.concatenate(([0], ends[:-1] + 1))
            parts.append((mixed((sums[ends] - sums[starts]) * self.inverse[starts]), ends + at))
        return tuple(np.concatenate(x) for x in zip(*parts, strict=True)) if len(parts) > 1 else parts[0]

    def windows(self, raw: bytes, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(hash, start, end, record) of the windows of records that each end in a line feed."""
        codes, sums = self._sums(raw)
        ends = np.flatnonzero((codes == 32) | (codes == 10))
        starts = np.concatenate(([0], ends[:-1] + 1))
        closes = codes[ends] == 10
        record = np.cumsum(closes) - closes
        last = ends[width - 1 :]
        whole = record[: len(last)] == record[width - 1 :]
        first, last, record = starts[: len(whole)][whole], last[whole], record[: len(whole)][whole]
        return mixed((sums[last] - sums[first]) * self.inverse[first]), first, last, record


def _pieces(raw: bytes, mark: bytes, least: int = 1 << 20):
    """Cuts raw behind the first mark after each `least` bytes."""
    at = 0
    while at < len(raw):
        end = raw.find(mark, at + least) + 1 or len(raw)
        yield at, raw[at:end]
        at = end


def sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    """The least of each `width` neighbours, by minima over spans that double."""
    out, span = x, 1
    while span < width:
        step = min(span, width - span)
        out, span = np.minimum(out[:-step], out[step:]), span + step
    return out


def pairs(h: np.ndarray) -> np.ndarray:
    """Hashes of neighbouring words."""
    return mixed(h[:-1] * _A + h[1:] * _B)


def super_kmers(flat: bytes, rolling: Rolling, width: int = WIDTH, common: np.ndarray | None = None) -> list[tuple[int, int, int, int, int]]:
    """(minimiser, first window, end window, start, stop) for each run of windows that share a minimiser: flat[start:stop] holds its words."""
    h, ends = rolling.words(flat)
    if len(h) < width:
        return []
    order = pairs(h)
    if common is not None and len(common):
        last = common[np.minimum(np.searchsorted(common, order), len(common) - 1)] == order
        order = (order >> np.uint64(1)) | (last.astype(np.uint64) << np.uint64(63))
    least = sliding_least(order, width - PAIR + 1)
    firsts = np.concatenate(([0], np.flatnonzero(least[1:] != least[:-1]) + 1))
    closes = np.append(firsts[1:], len(least))
    starts = np.concatenate(([0], ends + 1))[firsts]
    return list(zip(least[firsts].tolist(), firsts.tolist(), closes.tolist(), starts.tolist(), ends[closes + width - 2].tolist(), strict=True))


def common_pairs(rows: DataFrame, total: int, bucket_bytes: int, sample_bytes: int = SAMPLE_BYTES) -> np.ndarray:
    """Hashes of word pairs that, by a sample of about `sample_bytes`, would fill a bucket alone; `MAX_COMMON` at most, the most frequent."""
    every = max(1, math.ceil(total / sample_bytes))
    sample = rows.where(F.pmod(F.xxhash64("_order", "_mark"), F.lit(every)) == 0).select(text_of("_row.text").alias("text"))

    def step(batches):
        rolling = Rolling()
        for batch in batches:
            found = [pairs(rolling.words(b" ".join(words))[0]) for raw in batch.column(0).cast(pa.binary()).to_pylist() if len(words := raw.split()) >= WIDTH]
            if found:
                pair, n = np.unique(np.concatenate(found), return_counts=True)
                yield {"pair": pair[n > 1].view(np.int64), "n": n[n > 1]}

    least = max(8, bucket_bytes // (80 * every))
    counted = map_arrow(sample, struct(pair="bigint", n="bigint"), step).groupBy("pair").agg(F.sum("n").alias("n")).where(F.col("n") >= least)
    return np.sort(np.array([r.pair for r in counted.orderBy(F.desc("n"), "pair").limit(MAX_COMMON).select("pair").collect()], dtype=np.int64).view(np.uint64))


def planes(a: np.ndarray) -> bytes:
    """The bytes of an array, those of equal weight together: the high ones of small numbers compress to nothing."""
    return np.ascontiguousarray(a.view(np.uint8).reshape(-1, a.itemsize).T).tobytes()


def from_planes(b: bytes, kind) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(b, np.uint8).reshape(np.dtype(kind).itemsize, -1).T).view(kind).reshape(-1)


def _pack(records: dict, known: list, buckets: int):
    """Rows (bucket, load) of what a map task holds."""
    import zstandard

    press = zstandard.ZstdCompressor(level=3).compress
    by: dict[int, list] = {}
    for (least, packed), (order, places) in records.items():
        by.setdefault((least * 0x9E3779B97F4A7C15 >> 11) % buckets, []).append((order, packed, places))
    rows = []
    for bucket, own in by.items():
        own.sort()
        times = np.array([len(x[2]) for x in own], dtype=np.int32)
        places = np.array([p for x in own for p in x[2]], dtype=np.int64).reshape(-1, 3)
        order = np.array([x[0] for x in own], dtype=np.int64)
        columns = [planes(a) for a in (np.diff(order, prepend=np.int64(0)), times, np.ascontiguousarray(places[:, 0]), places[:, 1].astype(np.int32), (places[:, 2] - places[:, 1]).astype(np.int32))]
        rows.append((bucket, press(pickle.dumps((columns, b"\n".join(x[1] for x in own)), 5))))
    for at in range(0, len(known), KNOWN_ROWS):  # settled already; they may go to any bucket
        part = np.array(known[at : at + KNOWN_ROWS], dtype=np.int64)
        rows.append((int(mixed(part[:1, 0].view(np.uint64) + part[:1, 2].view(np.uint64))[0]) % buckets, press(pickle.dumps(part, 5))))
    return rows


def _packed(docs: DataFrame, width: int, buckets: int, flush_bytes: int, common=None) -> DataFrame:
    schema = struct(bucket="bigint", load="binary")

    def step(batches):
        rolling, records, known, held = Rolling(), {}, [], 0
        for batch in batches:
            for order, mark, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).cast(pa.binary()).to_pylist(), strict=True):
                words = raw.split()
                if len(words) < width:
                    continue
                flat = b" ".join(words)
                for least, first, end, start, stop in super_kmers(flat, rolling, width, common.value if common else None):
                    key = (least, flat[start:stop])
                    place = (mark, first, end)
                    seen = records.get(key)
                    if seen is None:
                        records[key] = (order, [place])
                        held += len(key[1]) + 200
                    elif order == seen[0]:
                        if place != seen[1][-1]:
                            seen[1].append(place)
                    elif order > seen[0]:
                        known.append((order, *place))
                    else:
                        known += [(seen[0], *p) for p in seen[1]]
                        records[key] = (order, [place])
                if held > flush_bytes or len(known) > 500_000:
                    for row in _pack(records, known, buckets):
                        yield {"bucket": [row[0]], "load": [row[1]]}
                    records, known, held = {}, [], 0
        for row in _pack(records, known, buckets):
            yield {"bucket": [row[0]], "load": [row[1]]}

    return map_arrow(docs, schema, step)


def _repeated(loads: list[bytes], width: int, rolling: Rolling | None = None) -> np.ndarray:
    """Rows (order, mark, first, end) of repeated windows in a bucket."""
    import zstandard

    read = zstandard.ZstdDecompressor().decompress
    orders, owners, places, packed, found, n = [], [], [], [], [], 0
    for load in loads:
        got = pickle.loads(read(load))
        if isinstance(got, np.ndarray):
            found.append(got)
            continue
        gaps, times, mark, start, run = (from_planes(b, k) for b, k in zip(got[0], (np.int64, np.int32, np.int64, np.int32, np.int32), strict=True))
        owners.append(np.repeat(np.arange(len(times)) + n, times))
        n += len(times)
        packed += (got[1], b"\n")
        orders.append(np.cumsum(gaps))
        places.append(np.stack((mark, start.astype(np.int64), start.astype(np.int64) + run), axis=1))
    if packed:
        order, raw = np.concatenate(orders), b"".join(packed)
        parts, seen = [], 0
        rolling = rolling or Rolling()
        for at, piece in _pieces(raw, b"\n"):
            h, a, b, whose = rolling.windows(piece, width)
            parts.append((h, a + at, b + at, whose + seen))
            seen = int(parts[-1][3][-1]) + 1
        h, a, b, whose = (np.concatenate(x) for x in zip(*parts, strict=True))
        by = np.argsort(h)
        h, o = h[by], order[whose[by]]
        head = np.flatnonzero(np.concatenate(([True], h[1:] != h[:-1])))
        size = np.diff(np.append(head, len(h)))
        least = np.minimum.reduceat(o, head)
        open_runs = np.maximum.reduceat(o, head) > least
        run = np.repeat(np.arange(len(head)), size)
        repeat = np.zeros(len(h), dtype=bool)
        repeat[by] = o > least[run]
        held = np.flatnonzero(open_runs[run])  # runs in which documents differ: all their strings must be those of the first
        one, other = by[held], by[head[run[held]]]
        strings = zip(a[one].tolist(), b[one].tolist(), a[other].tolist(), b[other].tolist(), strict=True)
        same = np.fromiter((raw[i:j] == raw[k:m] for i, j, k, m in strings), bool, len(held))
        for r in np.unique(run[held[~same]]).tolist():  # different windows of one hash: told apart by their strings
            members = by[head[r] : head[r] + size[r]].tolist()
            first: dict[bytes, int] = {}
            for i in members:
                s = raw[a[i] : b[i]]
                first[s] = min(first.get(s, NO_ID), int(order[whose[i]]))
            for i in members:
                repeat[i] = first[raw[a[i] : b[i]]] < order[whose[i]]
        if repeat.any():
            base = np.searchsorted(whose, np.arange(n + 1))
            owner, place = np.concatenate(owners), np.concatenate(places)
            out = []
            hit = np.add.reduceat(np.append(repeat, False).astype(np.int64), base[:-1]) > 0
            full = np.minimum.reduceat(repeat, base[:-1])
            for k, (mark, first, end) in zip(owner[hit[owner]].tolist(), place[hit[owner]].tolist(), strict=True):
                if full[k]:
                    out.append((order[k], mark, first, end))
                    continue
                flags = np.flatnonzero(np.diff(np.concatenate(([0], repeat[base[k] : base[k + 1]], [0]))))
                out += [(order[k], mark, first + x, first + y) for x, y in zip(flags[::2].tolist(), flags[1::2].tolist(), strict=True)]
            found.append(np.array(out, dtype=np.int64))
    return np.concatenate(found) if found else np.zeros((0, 4), dtype=np.int64)


def keyed(docs: DataFrame, max_repeated: int = MAX_REPEATED) -> DataFrame:
    """Each row as `_row` with its key: its doc_id (nulls last), and a hash of its text that tells apart different texts of
    one doc_id. A unique doc_id needs no hash, so it has 0; with more repeated ids than a broadcast takes, all rows have one."""
    rows = whole_rows(docs, F.coalesce(F.col("doc_id").cast("bigint"), F.lit(NO_ID)).alias("_order"), F.xxhash64(text_of()).alias("_mark"))
    order = F.col("doc_id").cast("bigint")
    repeated = materialise(docs.where(order.isNotNull()).groupBy(order.alias("_order")).count().where("count > 1").select("_order"))
    if repeated.count() > max_repeated:
        return rows
    known = rows.join(F.broadcast(repeated.withColumn("_many", F.lit(True))), "_order", "left")
    return known.select("_order", F.when(F.col("_many") | (F.col("_order") == NO_ID), F.col("_mark")).otherwise(0).alias("_mark"), "_row")


def repeated_windows(rows: DataFrame, width: int = WIDTH, bucket_bytes: int = BUCKET_BYTES, flush_bytes: int = 48_000_000) -> DataFrame:
    """_order, _mark, first, end: ranges of repeated windows of keyed rows, by the key of their row."""
    total = rows.agg(F.sum(F.octet_length("_row.text"))).first()[0] or 0
    buckets = max(16, math.ceil(total / bucket_bytes))
    common = rows.sparkSession.sparkContext.broadcast(common_pairs(rows, total, bucket_bytes))
    schema = struct(_order="bigint", _mark="bigint", first="bigint", end="bigint")

    rolling = Rolling()

    def bucket(table):
        got = _repeated(table.column("load").to_pylist(), width, rolling)
        return pa.table({c: got[:, i] for i, c in enumerate(("_order", "_mark", "first", "end"))})

    return _packed(rows.select("_order", "_mark", text_of("_row.text").alias("text")), width, buckets, flush_bytes, common).groupBy("bucket").applyInArrow(bucket, schema)


def _covered(n: int, ranges: list[dict], width: int) -> np.ndarray:
    mark = np.zeros(n + 1, dtype=np.int64)
    for r in ranges or ():
        mark[r["first"]] += 1
        mark[min(n, r["end"] + width - 1)] -= 1
    return np.cumsum(mark[:n]) > 0


def removed(docs: DataFrame, width: int = WIDTH, **how) -> DataFrame:
    """`_row`, a row of docs, and `ranges`, its repeated windows."""
    rows = keyed(docs)
    ranges = repeated_windows(rows, width, **how).groupBy("_order", "_mark").agg(F.collect_set(F.struct("first", "end")).alias("ranges"))
    return rows.join(ranges, ["_order", "_mark"], "left").select("_row", "ranges")


def strip(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """The rows of docs with the kept words, joined by one blank, as `text`; texts that lose nothing stay as they are."""
    plain = removed(docs, width)
    columns, schema = docs.columns, docs.schema

    def step(batches):
        for batch in batches:
            out = []
            for text, ranges in zip(batch.column(columns.index("text")).to_pylist(), batch.column(len(columns)).to_pylist(), strict=True):
                if ranges:
                    words = text.encode().split()
                    gone = _covered(len(words), ranges, width)
                    text = b" ".join(w for w, g in zip(words, gone.tolist(), strict=True) if not g).decode()
                out.append(text)
            yield {c: batch.column(i) for i, c in enumerate(columns)} | {"text": out}

    name = "ranges"
    while name in columns:
        name += "_"
    return map_arrow(plain.select("_row.*", F.col("ranges").alias(name)), schema, step)


def digest(docs: DataFrame) -> DataFrame:
    schema = struct(doc_id="bigint", n_words="bigint", n_removed="bigint", kept_sha256="string")

    def step(batches):
        for batch in batches:
            out = {"n_words": [], "n_removed": [], "kept_sha256": []}
            for raw, ranges in zip(batch.column(1).cast(pa.binary()).to_pylist(), batch.column(2).to_pylist(), strict=True):
                words = raw.split()
                kept = words
                if ranges:
                    gone = _covered(len(words), ranges, WIDTH)
                    kept = [w for w, g in zip(words, gone.tolist(), strict=True) if not g]
                out["n_words"].append(len(words))
                out["n_removed"].append(len(words) - len(kept))
                out["kept_sha256"].append(hashlib.sha256(b" ".join(kept)).hexdigest())
            yield {"doc_id": batch.column(0)} | out

    plain = removed(docs.select("doc_id", text_of().alias("text")))
    return map_arrow(plain.select(F.col("_row.doc_id").cast("bigint").alias("doc_id"), "_row.text", "ranges"), schema, step)


ORACLE = """
with t as (select doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[ \\t\\n\\x0B\\f\\r]+'), lambda x: x <> '') as w from documents),
s as (select doc_id, unnest(range(1, len(w) - 11)) as i, w from t where len(w) >= 13),
g as (select doc_id, i, array_to_string(w[i:i + 12], ' ') as k from s),
f as (select k, min(doc_id) as first_doc from g group by k),
b as (select g.doc_id, g.i from g join f using (k) where f.first_doc < g.doc_id),
c as (select distinct doc_id, unnest(range(i, i + 13)) as p from b),
l as (select doc_id, list(p) as gone from c group by doc_id),
k as (select t.doc_id, len(w) as n, coalesce(len(gone), 0) as r,
  case when gone is null then w else list_transform(list_filter(list_zip(w, range(1, len(w) + 1)), lambda x: not list_contains(gone, x[2])), lambda x: x[1]) end as kept
  from t left join l using (doc_id))
select doc_id, cast(n as bigint) as n_words, cast(r as bigint) as n_removed, sha256(array_to_string(kept, ' ')) as kept_sha256 from k
"""
