"""SimHash near-dedup by segment popcounts.

A fingerprint of 64 bits is cut into 32 segments of two bits, and each segment is mapped to its number of ones. The
Manhattan distance of two such vectors never exceeds the Hamming distance of the fingerprints. Counts are held in
unary within their segment (its bits sorted), so the vector is one long and the distance one popcount.

Range join on a grid: the segments form `radius` + `extra` groups. At a distance of `radius` = 4 at least `extra` groups
agree in full, so both points share a cell of one of the grids over `extra` groups each. More points take finer grids:
`extra` follows from their number, as does the balance of rows dealt to grids against chance meetings in a cell; the
links are the same. Pairs in a cell are held to the Manhattan bound and then to the exact Hamming distance. Equal
fingerprints are one point; those of very many rows (at most `MOST_HOT` of them) are joined to their rows by broadcast; a cell of over `hot` points
is not paired by rows: slices of it go to tasks two at a time, and each sends a spanning forest of its links, so
no task sees an unbounded cell, and no link is lost to connectivity.

Defined results: null text has no words and fingerprint zero, linked like any other; a null doc_id is a row whose id
never names a component unless no other id is there; repeated rows give a result row each.
"""

from __future__ import annotations

from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from prefroute.session import materialise

from .common import extended, map_arrow, struct, text_of, whole_rows
from .components import components

SHINGLE, RADIUS, SEED, BITS = 4, 4, 42, 64
SLICE = 2048
MOST_HOT = 10_000
_BLOCK = 4096


def fingerprint(raw: bytes, width: int = SHINGLE) -> int:
    """Unsigned fingerprint of a text in UTF-8."""
    from xxhash import xxh64_intdigest

    words = raw.lower().split()  # bytes: A-Z only
    n = len(words)
    if not n:
        return 0
    flat = b" ".join(words)
    if n <= width:
        hashes = [xxh64_intdigest(flat, SEED)]
    else:
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, n) + 1).tolist()
        starts = [0, *ends]
        hashes = [xxh64_intdigest(flat[a : b - 1], SEED) for a, b in zip(starts, ends[width - 1 :], strict=False)]
    h = np.array(hashes, dtype="<u8")
    ones = np.zeros(BITS, dtype=np.int64)
    for k in range(0, len(h), _BLOCK):
        ones += np.unpackbits(h[k : k + _BLOCK].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keep, and fp as a signed long."""
    schema = extended(docs.select(*keep).schema, "fp", "bigint")
    n = len(keep)

    def step(batches):
        for batch in batches:
            fps = np.array([fingerprint(raw) for raw in batch.column(n).cast(pa.binary()).to_pylist()], dtype=np.uint64)
            yield {c: batch.column(i) for i, c in enumerate(keep)} | {"fp": pa.array(fps.view(np.int64))}

    return map_arrow(docs.select(*keep, text_of().alias("_t")), schema, step)


def unary_counts(fp: Column) -> Column:
    """Each two-bit segment's number of ones in unary: 00, 01 or 11."""
    odd = F.lit(0x5555555555555555)
    next_bit = F.shiftrightunsigned(fp, 1)
    return fp.bitwiseOR(next_bit).bitwiseAND(odd).bitwiseOR(F.shiftleft(fp.bitwiseAND(next_bit).bitwiseAND(odd), 1))


def fineness(points: int, radius: int = RADIUS) -> int:
    """The `extra` of least work: rows dealt to grids, and pairs that meet by chance (two random segments agree in 3 of 8 cases)."""
    segments = BITS // 2
    work = lambda e: comb(radius + e, e) * (points + points**2 / 2 * 0.375 ** (segments * e / (radius + e)))
    return min(range(1, segments - radius + 1), key=work)


def grids(radius: int = RADIUS, extra: int = 3) -> list[int]:
    """Masks, as signed longs: every choice of `extra` out of radius + extra groups of segments."""
    groups = [0] * (radius + extra)
    for segment in range(BITS // 2):
        groups[segment % len(groups)] |= 3 << (2 * segment)
    masks = [sum(groups[g] for g in chosen) for chosen in combinations(range(len(groups)), extra)]
    return [m - (1 << 64) if m >> 63 else m for m in masks]


def forest(fps: np.ndarray, radius: int = RADIUS) -> list[tuple[int, int]]:
    """Links that connect all that is linked within `radius`: at most one fewer than there are points."""
    values = np.unique(fps).view(np.uint64)
    left, out = values, []
    while len(left):
        stack, left = [left[0]], left[1:]
        while stack and len(left):
            point = stack.pop()
            near = np.bitwise_count(left ^ point) <= radius
            out += [(point, x) for x in left[near]]
            stack += list(left[near])
            left = left[~near]
    return [(int(a.astype(np.int64)), int(b.astype(np.int64))) for a, b in out]


def links(points: DataFrame, radius: int = RADIUS, hot: int = 128, extra: int | None = None) -> DataFrame:
    """points: distinct fp. Links (a, b) with the same components as all pairs within `radius`."""
    extra = extra or max(3, fineness(points.count(), radius))
    cell = points.select("fp", unary_counts(F.col("fp")).alias("u"), F.posexplode(F.array(*[F.lit(m) for m in grids(radius, extra)])).alias("grid", "mask")).select("fp", "u", "grid", F.col("u").bitwiseAND(F.col("mask")).alias("cell"))
    crowded = materialise(cell.groupBy("grid", "cell").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > hot))
    calm = cell.join(crowded.hint("merge"), ["grid", "cell"], "left_anti")
    a, b = calm.select("grid", "cell", F.col("fp").alias("a"), F.col("u").alias("ua")), calm.select("grid", "cell", F.col("fp").alias("b"), F.col("u").alias("ub"))
    near = (
        a.join(b.hint("merge"), (a["grid"] == b["grid"]) & (a["cell"] == b["cell"]) & (F.col("a") < F.col("b")) & (F.bit_count(F.col("ua").bitwiseXOR(F.col("ub"))) <= radius) & (F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= radius))
        .select("a", "b")
    )
    slices = F.ceil(F.col("n") / SLICE).cast("int")
    own = F.pmod(F.xxhash64("fp"), F.col("slices")).cast("int")
    dealt = (
        cell.join(crowded.hint("merge"), ["grid", "cell"])
        .withColumn("slices", slices)
        .withColumn("own", own)
        .withColumn("other", F.explode(F.sequence(F.lit(0), F.col("slices") - 1)))
        .select("grid", "cell", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "fp")
    )

    def span(table):
        found = forest(table.column("fp").to_numpy(), radius)
        return pa.table({"a": pa.array([x for x, _ in found], pa.int64()), "b": pa.array([x for _, x in found], pa.int64())})

    return near.unionByName(dealt.groupBy("grid", "cell", "i", "j").applyInArrow(span, struct(a="bigint", b="bigint")))


def grouped(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keep, fp, root (the smallest fp of the component) and component_id (its smallest doc_id)."""
    fps = materialise(fingerprints(docs, keep))
    points = materialise(fps.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("n")))
    roots = components(links(points.select("fp")))
    rooted = materialise(points.join(roots.hint("merge"), points["fp"] == roots["node"], "left").select("fp", "least", "n", F.coalesce("root", "fp").alias("root")))
    named = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    told = materialise(rooted.join(named.hint("merge"), "root").select("fp", "root", "component_id", "n"))
    rows = points.agg(F.sum("n")).first()[0] or 0
    many = F.col("n") > max(SLICE, rows // MOST_HOT)  # so at most MOST_HOT fingerprints
    hot = F.broadcast(told.where(many).drop("n"))
    return fps.join(hot, "fp").unionByName(fps.join(hot, "fp", "left_anti").join(told.where(~many).drop("n").hint("merge"), "fp"))


def keep_one(docs: DataFrame) -> DataFrame:
    """One row of each component stays: that of the smallest doc_id, then text hash; repeated rows go too."""
    mark = F.xxhash64(text_of()).alias("_mark")
    g = grouped(docs.select("doc_id", mark, "text"), ("doc_id", "_mark"))
    first = g.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "_mark")).alias("k")).select(F.col("k.doc_id").alias("_id"), F.col("k._mark").alias("_m"))
    rows = whole_rows(docs, "doc_id", mark)
    return rows.join(first.hint("merge"), F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("_mark") == F.col("_m")), "left_semi").dropDuplicates(["doc_id", "_mark"]).select("_row.*")


def digest(docs: DataFrame) -> DataFrame:
    g = grouped(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text"))
    return g.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
