"""LM scoring: stupid backoff over counts of all documents, each document scored by the counts of the others.

Documents are dealt to blocks by a hash. A block explodes its texts into n-grams of orders one to three and keeps each
distinct one once with its count; the counts of all blocks are summed by the hash of the n-gram, joined back to the
blocks, and each block takes off a document's own counts and sums per document. A frequent n-gram is one row a block,
never a row per occurrence.

The join has two plans of one result. "rows": a table (order, hash, block, n), its sums by (order, hash), and their join;
rows and messages grow in proportion to the text, at any size, and partitions of frequent n-grams are split by AQE. "packed":
a block sends its sorted hashes to the bucket that their top bits name as one compressed message, about five bytes an
n-gram, and the bucket answers in the order of the question; that moves about a fifth as much, but makes a message per
block and bucket, whose number grows with the square of the text. So it's taken up to `MAX_BUCKETS` buckets only.

Score of a word w after u, v, with counts of the other documents: c(uvw)/c(uv) if seen, else a*c(vw)/c(v), else
a^2*c(w)/N; an unseen word counts half. At the start of a text, orders without context are skipped without penalty.

Defined results: null text has no words, score zero and null mean; repeated rows are documents of their own; a null doc_id stays null;
with one document only, N counts as one.
"""

from __future__ import annotations

import math
from collections import Counter

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefroute.session import materialise

from .common import map_arrow, struct, text_of
from .substrings import mixed

ALPHA, ORDER = 0.4, 3
BLOCK_BYTES, BUCKET_BYTES = 10_000_000, 3_000_000
MAX_BUCKETS = 4096
SPARE_BITS = 28  # hashes are this much wider than the number of words: one n-gram in 2^28 at most shares its hash, at any size
_STEPS = tuple(np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9))  # fixed values: odd multipliers


class Hashes(dict):
    """Word hashes, remembered; emptied when large."""

    def __missing__(self, word: bytes) -> int:
        from xxhash import xxh64_intdigest

        if len(self) > 300_000:
            self.clear()
        value = self[word] = xxh64_intdigest(word)
        return value


def ngrams(words: list[bytes], hashes: Hashes, order: int = ORDER) -> list[np.ndarray]:
    """Hashes of the n-grams that end at each word, by order; order k has no value for the first k - 1 words."""
    h = np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words))
    out = [mixed(h * _STEPS[0])]
    for k in range(1, order):
        out.append(mixed(out[-1][:-1] * _STEPS[k] + h[k:]))
    return out


class Block:
    """The n-grams of a block of texts that occur so many times each: distinct hashes with counts, or, with places, where each word finds its own."""

    def __init__(self, texts: list[bytes], times: np.ndarray, order: int = ORDER, places: bool = False, shift: int = 0):
        hashes = Hashes()
        parts: list[list[np.ndarray]] = [[] for _ in range(order)]
        self.sizes = []
        for raw in texts:
            words = raw.split()
            self.sizes.append(len(words))
            if words:
                for k, g in enumerate(ngrams(words, hashes, order)):
                    parts[k].append(g)
        self.unique, self.counts, self.at = [], [], []
        for p in parts:
            flat = (np.concatenate(p) if p else np.zeros(0, np.uint64)) >> np.uint64(shift)
            if places:
                u, at, c = np.unique(flat, return_inverse=True, return_counts=True)
                self.at.append(at)
            elif (times == 1).all():
                u, c = np.unique(flat, return_counts=True)
            else:
                u, at = np.unique(flat, return_inverse=True)
                c = np.bincount(at, np.repeat(times, np.maximum(np.array(self.sizes) - len(self.unique), 0)), len(u)).astype(np.int64)
            self.unique.append(u)
            self.counts.append(c)


def _press(a: np.ndarray) -> bytes:
    """Byte planes, compressed: the high planes of small numbers vanish."""
    import zstandard

    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(a.view(np.uint8).reshape(-1, a.itemsize).T).tobytes())


def _unpress(b: bytes, kind) -> np.ndarray:
    import zstandard

    size = np.dtype(kind).itemsize
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(b), np.uint8).reshape(size, -1)
    return np.ascontiguousarray(planes.T).view(kind).reshape(-1)


def _sliced(unique: np.ndarray, bits: int, width: int = 64) -> np.ndarray:
    """Ends of the buckets in sorted hashes of so many bits."""
    tops = (np.arange(1, 1 << bits, dtype=np.uint64) << np.uint64(width - bits)) if bits else np.zeros(0, np.uint64)
    return np.concatenate(([0], np.searchsorted(unique, tops), [len(unique)]))


def merged(plain: DataFrame) -> DataFrame:
    """doc_id, text, m: equal rows of a batch as one with their number, so that a row that occurs very often does not fill a
    block. Equal rows score alike, so it makes no difference which of them are merged."""
    schema = struct(doc_id="bigint", text="string", m="bigint")

    def step(batches):
        for batch in batches:
            count = Counter(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True))
            yield {"doc_id": [d for d, _ in count], "text": [t for _, t in count], "m": list(count.values())}

    return map_arrow(plain, schema, step)


def scores(docs: DataFrame, order: int = ORDER, alpha: float = ALPHA, plan: str = "auto") -> DataFrame:
    """doc_id, n_words, log_score (natural), mean_log_score. plan: "rows", "packed", or by the number of buckets."""
    plain = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text_of().alias("text"))

    def measure(batches):
        for batch in batches:
            raws = batch.column(0).cast(pa.binary()).to_pylist()
            yield {"bytes": [sum(map(len, raws))], "words": [sum(len(r.split()) for r in raws)]}

    total_bytes, total_words = map_arrow(plain.select("text"), struct(bytes="bigint", words="bigint"), measure).agg(F.sum("bytes"), F.sum("words")).first()
    total_bytes, total_words = total_bytes or 0, total_words or 0
    blocks = max(4, math.ceil(total_bytes / BLOCK_BYTES))
    bits = max(3, math.ceil(math.log2(max(1, total_bytes / BUCKET_BYTES))))
    if plan == "auto":
        plan = "packed" if 1 << bits <= MAX_BUCKETS else "rows"
    width = 64 if plan == "rows" else min(64, math.ceil(math.log2(max(2, total_words))) + SPARE_BITS)
    shift = 64 - width
    dealt = merged(plain).withColumn("block", F.pmod(F.xxhash64("doc_id", "text"), F.lit(blocks)).cast("int"))

    def ask(key, table):
        block = Block(table.column("text").cast(pa.binary()).to_pylist(), table.column("m").to_numpy(), order, shift=shift)
        rows = {"bucket": [], "block": [], "order": [], "grams": [], "counts": []}
        for k in range(order):
            ends = _sliced(block.unique[k], bits, width)
            for b in np.flatnonzero(np.diff(ends)).tolist():
                own = slice(ends[b], ends[b + 1])
                grams = block.unique[k][own]
                for name, value in zip(rows, (b, key[0].as_py(), k, _press(np.diff(grams, prepend=np.uint64(0))), _press(block.counts[k][own].astype(np.uint32))), strict=True):
                    rows[name].append(value)
        return pa.table(rows, schema=question)

    def answer(table):
        rows = table.to_pylist()
        out = {"block": [], "bucket": [], "order": [], "totals": []}
        for k in range(order):
            own = [r for r in rows if r["order"] == k]
            if not own:
                continue
            grams = [np.cumsum(_unpress(r["grams"], np.uint64), dtype=np.uint64) for r in own]
            unique, at = np.unique(np.concatenate(grams), return_inverse=True)
            totals = np.bincount(at, weights=np.concatenate([_unpress(r["counts"], np.uint32) for r in own]), minlength=len(unique)).astype(np.uint64)[at]
            for r, part in zip(own, np.split(totals, np.cumsum([len(g) for g in grams])[:-1]), strict=True):
                for name, value in zip(out, (r["block"], r["bucket"], k, _press(part)), strict=True):
                    out[name].append(value)
        return pa.table(out, schema=reply)

    def score(left, right):
        block = Block(left.column("text").cast(pa.binary()).to_pylist(), left.column("m").to_numpy(), order, places=True, shift=shift)
        sizes = np.array(block.sizes, dtype=np.int64)
        if plan == "rows":
            by_order = {k: right.filter(pc.equal(right.column("order"), k)) for k in range(order)}
            sorted_totals = [t.column("total").to_numpy()[np.argsort(t.column("gram").to_numpy().view(np.uint64))] for t in by_order.values()]
        else:
            replies = sorted(right.to_pylist(), key=lambda r: (r["order"], r["bucket"]))
            sorted_totals = [np.concatenate([_unpress(r["totals"], np.uint64) for r in replies if r["order"] == k] or [np.zeros(0, np.uint64)]) for k in range(order)]
        owner = np.repeat(np.arange(len(sizes)), sizes)
        starts = np.cumsum(sizes) - sizes
        others, n = [], len(owner)
        for k in range(order):
            total = sorted_totals[k].astype(np.int64)
            has = (np.arange(n) - starts[owner]) >= k
            full = np.full(n, -1, dtype=np.int64)  # -1: no such n-gram here
            at, mine = block.at[k], owner[has]
            _, pos, own = np.unique(at * max(1, len(sizes)) + mine, return_inverse=True, return_counts=True)
            full[has] = total[at] - own[pos]
            others.append(full)
        rest = np.maximum(1, total_words - sizes)[owner] if n else np.zeros(0)
        value = np.log(np.where(others[0] > 0, others[0], 0.5)) - np.log(rest) if n else np.zeros(0)
        for k in range(1, order):  # each order, where it has context and counts, replaces what the orders below gave
            context = np.concatenate(([0], others[k - 1][:-1])) if n else others[k - 1]
            seen = others[k] > 0
            value = np.where(seen, np.log(np.where(seen, others[k], 1)) - np.log(np.where(seen, np.maximum(context, 1), 1)), np.where(others[k] < 0, value, value + math.log(alpha)))
        sums = np.add.reduceat(np.append(value, 0.0), np.minimum(starts, n)) if len(sizes) else np.zeros(0)
        sums = np.where(sizes > 0, sums, 0.0)
        mean = [float(s / m) if m else None for s, m in zip(sums, sizes, strict=True)]
        out = pa.table({"doc_id": left.column("doc_id"), "n_words": sizes, "log_score": sums, "mean_log_score": pa.array(mean, pa.float64())})
        return out.take(np.repeat(np.arange(len(sizes)), left.column("m").to_numpy()))

    result = struct(doc_id="bigint", n_words="bigint", log_score="double", mean_log_score="double")
    question = pa.schema([("bucket", pa.int32()), ("block", pa.int32()), ("order", pa.int32()), ("grams", pa.binary()), ("counts", pa.binary())])
    reply = pa.schema([("block", pa.int32()), ("bucket", pa.int32()), ("order", pa.int32()), ("totals", pa.binary())])
    if plan == "rows":
        def counted(key, table):
            block = Block(table.column("text").cast(pa.binary()).to_pylist(), table.column("m").to_numpy(), order)
            sizes = [len(u) for u in block.unique]
            return pa.table({"block": np.full(sum(sizes), key[0].as_py(), np.int32), "order": np.repeat(np.arange(order, dtype=np.int32), sizes), "gram": np.concatenate(block.unique).view(np.int64), "n": np.concatenate(block.counts)})

        grams = materialise(dealt.groupBy("block").applyInArrow(counted, struct(block="int", order="int", gram="bigint", n="bigint")))
        table = grams.groupBy("order", "gram").agg(F.sum("n").alias("total"))
        answered = grams.drop("n").join(table, ["order", "gram"]).select("block", "order", "gram", "total")
        return dealt.groupBy("block").cogroup(answered.groupBy("block")).applyInArrow(score, result)
    asked = dealt.groupBy("block").applyInArrow(ask, struct(bucket="int", block="int", order="int", grams="binary", counts="binary"))
    answered = asked.groupBy("bucket").applyInArrow(answer, struct(block="int", bucket="int", order="int", totals="binary"))
    return dealt.groupBy("block").cogroup(answered.groupBy("block")).applyInArrow(score, result)


def digest(docs: DataFrame) -> DataFrame:
    return scores(docs).select("doc_id", "n_words", F.round("log_score", 4).alias("log_score"), F.round("mean_log_score", 6).alias("mean_log_score"))


ORACLE = """
with d as (select row_number() over () as r, doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[ \\t\\n\\x0B\\f\\r]+'), lambda x: x <> '') as w from documents),
t as (select r, unnest(w) as w, generate_subscripts(w, 1) as i from d),
g as (select r, i, w, lag(w) over (partition by r order by i) as v, lag(w, 2) over (partition by r order by i) as u from t),
e as (select r, i, hash(w) as a, case when i > 1 then hash(v, w) end as b, case when i > 2 then hash(u, v, w) end as c, hash(v) as va, case when i > 2 then hash(u, v) end as uv from g),
n1 as (select a, count(*) as n from e group by a), n2 as (select b, count(*) as n from e where b is not null group by b), n3 as (select c, count(*) as n from e where c is not null group by c),
o1 as (select r, a, count(*) as n from e group by r, a), o2 as (select r, b, count(*) as n from e where b is not null group by r, b), o3 as (select r, c, count(*) as n from e where c is not null group by r, c),
l1 as (select o1.r, o1.a, n1.n - o1.n as n from o1 join n1 using (a)), l2 as (select o2.r, o2.b, n2.n - o2.n as n from o2 join n2 using (b)), l3 as (select o3.r, o3.c, n3.n - o3.n as n from o3 join n3 using (c)),
z as (select count(*) as n from t),
s as (select e.r, e.i, x1.n as c1, x2.n as c2, x3.n as c3, y1.n as d1, y2.n as d2, greatest(1, z.n - len(d.w)) as rest
  from e join d on d.r = e.r cross join z left join l1 x1 on x1.r = e.r and x1.a = e.a left join l2 x2 on x2.r = e.r and x2.b = e.b left join l3 x3 on x3.r = e.r and x3.c = e.c
  left join l1 y1 on y1.r = e.r and y1.a = e.va left join l2 y2 on y2.r = e.r and y2.b = e.uv),
p as (select r, case when i > 2 and c3 > 0 then ln(c3 / d2)
  when i > 1 and c2 > 0 then ln(c2 / d1) + (case when i > 2 then ln(0.4) else 0 end)
  else ln((case when c1 > 0 then c1 else 0.5 end) / rest) + ln(0.4) * (least(i, 3) - 1) end as lp from s),
q as (select r, sum(lp) as x from p group by r)
select doc_id, cast(len(w) as bigint) as n_words, round(coalesce(x, 0.0), 4) as log_score, round(case when len(w) > 0 then x / len(w) end, 6) as mean_log_score
from d left join q using (r)
"""
