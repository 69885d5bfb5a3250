"""Mixing sources to target weights by entropy balancing.

Among all document rates that meet the token constraint of every source and stay under `most`, the ones of least
divergence from the uniform rate tilt exponentially with the size of a document: rate = min(most, exp(multiplier of the
source x size)). The dual is convex; Newton iterations solve it on sums of size x rate and of their slope, kept inside a
bracket, with a step for all sources at once. Rates depend on source and size alone, so the sums run over the number of
documents by source and size, which is exact and small. A document has one source, so the Hessian is diagonal.

Rates become whole copies by systematic rounding along the documents of a source, from large to small, so that the
sum of words drifts by about one document; what is left is settled by a few cut copies.

Rounding needs the running sum of rates before a document. Equal documents (source, size, doc_id) are one group with a
count; a cell (source, size, hash slice of about `cell_rows` documents) starts at the sum of the cells before it. So
neither a source, nor a size, nor a repeated or null doc_id with a third of all rows lands in one task.

Defined results: null text has size 0; a null source is a source of its own, last in order; a document of no words
is never taken; repeated rows are documents of their own; a null doc_id is mixed like any other.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from prefroute.operators.behavior import dense_ids
from prefroute.session import materialise

from .common import text_of, word_list

# fixed values: the weights of sources, in order, repeating
WEIGHTS = (3, 1, 2)
SHARE, MOST = 1.5, 2.0
CELL_ROWS, CHUNK = 1000, 1000


def sized(docs: DataFrame) -> DataFrame:
    """doc_id, source, size."""
    return docs.select("doc_id", "source", F.size(word_list(text_of())).cast("bigint").alias("size"))


def targets(hist: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """source, source_size, n, target from counts (source, size, n). The excess is shared again until no source is above
    its limit: each round is one aggregate over sources, and the level only rises."""
    by_source = hist.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("source_size"), F.sum("n").alias("n"))
    ranked = dense_ids(by_source.withColumn("_null", F.col("source").isNull()), ["_null", "source"], "rank")
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod("rank", F.lit(len(weights))) + 1).cast("int"))
    s = materialise(ranked.select("source", "source_size", "n", weight.alias("weight"), (most * F.col("source_size")).alias("cap")))
    whole = s.agg((share * F.sum("source_size")).alias("words")).first().words or 0.0
    level, full = 0.0, -1
    while True:
        above = F.col("cap") <= level * F.col("weight")
        row = s.agg(F.sum(above.cast("int")).alias("k"), F.sum(F.when(above, F.col("cap")).otherwise(0.0)).alias("held"), F.sum(F.when(above, 0.0).otherwise(F.col("weight"))).alias("open")).first()
        if row.k == full or not row.open:
            break
        full, level = row.k, (whole - row.held) / row.open
    return s.select("source", "source_size", "n", F.least("cap", level * F.col("weight") if row.open else F.col("cap")).alias("target"))


def tilted(multiplier: Column, size: Column, most: float = MOST) -> Column:
    return F.exp(F.least(F.lit(math.log(most)), multiplier * size))


def balanced(hist: DataFrame, goals: DataFrame, most: float = MOST, exact: float = 1e-10, rounds: int = 200) -> DataFrame:
    """goals with `multiplier`: null where the source takes nothing or all of its limit, whose rates need no tilt."""
    none = F.lit(None).cast("double")
    free = (F.col("target") > 0) & (F.col("target") < most * F.col("source_size"))
    state = materialise(goals.where(free).select("source", "target", F.lit(0.0).alias("m"), none.alias("low"), none.alias("high"), F.lit(False).alias("done"), (F.col("n") / F.col("source_size")).alias("unit")))
    counts = hist.where("size > 0").select(F.col("source").alias("_s"), "size", F.col("n").cast("double").alias("n"))
    size, m = F.col("size").cast("double"), F.col("m")
    for _ in range(rounds):
        if state.where(~F.col("done")).isEmpty():
            break
        rate = tilted(m, size, most)
        sums = (
            counts.join(state.where(~F.col("done")), F.col("source").eqNullSafe(F.col("_s")))
            .groupBy(F.col("_s").alias("_g"))
            .agg(F.sum(F.col("n") * size * rate).alias("words"), F.sum(F.when(m * size < math.log(most), F.col("n") * size * size * rate).otherwise(0.0)).alias("slope"))
        )
        gap = F.col("words") - F.col("target")
        low, high = F.when(gap < 0, m).otherwise(F.col("low")), F.when(gap > 0, m).otherwise(F.col("high"))
        s = state.join(sums, F.col("source").eqNullSafe(F.col("_g")), "left").withColumn("gap", gap).withColumn("low", low).withColumn("high", high)
        newton = F.when(F.col("slope") > 0, m - F.col("gap") / F.col("slope"))
        inside = newton.isNotNull() & (F.col("low").isNull() | (newton > F.col("low"))) & (F.col("high").isNull() | (newton < F.col("high")))
        between = F.when(F.col("low").isNull(), F.least(-F.col("unit"), 2 * m)).when(F.col("high").isNull(), F.greatest(F.col("unit"), 2 * m)).otherwise((F.col("low") + F.col("high")) / 2)
        over = F.col("done") | (F.abs("gap") <= exact * F.col("target")) | (F.col("high") - F.col("low") <= 1e-15 * F.abs("high"))
        state = materialise(s.select("source", "target", F.when(over, m).when(inside, newton).otherwise(between).alias("m"), "low", "high", F.coalesce(over, F.lit(False)).alias("done"), "unit"))
    else:
        raise RuntimeError(f"no balance after {rounds} Newton steps")
    found = state.select(F.col("source").alias("_f"), F.col("m").alias("multiplier"))
    return goals.join(found, F.col("source").eqNullSafe(F.col("_f")), "left").drop("_f")


def rated(hist: DataFrame, most: float = MOST) -> DataFrame:
    """source, size, n, source_size, target, rate."""
    goals = targets(hist, most=most)
    g = materialise(balanced(hist, goals, most)).select(F.col("source").alias("_s"), "source_size", "target", "multiplier")
    rate = F.when(F.col("size") == 0, 0.0).when(F.col("multiplier").isNotNull(), tilted(F.col("multiplier"), F.col("size").cast("double"), most)).when(F.col("target") > 0, most).otherwise(0.0)
    return hist.join(g, F.col("source").eqNullSafe(F.col("_s"))).select("source", "size", "n", "source_size", "target", rate.alias("rate"))


def mix(docs: DataFrame, cell_rows: int = CELL_ROWS, chunk: int = CHUNK) -> DataFrame:
    """doc_id, source, size, source_size, target, rate, taken (words), copies (whole copies in it)."""
    groups = materialise(sized(docs).groupBy("source", "size", "doc_id").agg(F.count(F.lit(1)).alias("m")))
    hist = materialise(groups.groupBy("source", "size").agg(F.sum("m").alias("n"), F.count(F.lit(1)).alias("ids")))
    larger = W.partitionBy("source").orderBy(F.col("size").desc()).rowsBetween(W.unboundedPreceding, -1)  # a row per size
    rates = rated(hist.drop("ids"))
    rates = rates.withColumn("before", F.coalesce(F.sum("n").over(larger), F.lit(0))).withColumn("sum", F.coalesce(F.sum(F.col("n") * F.col("rate")).over(larger), F.lit(0.0)))
    slices = hist.select(F.col("source").alias("_hs"), F.col("size").alias("_hz"), F.ceil(F.col("ids") / cell_rows).alias("slices"))
    rates = materialise(rates.join(slices, F.col("source").eqNullSafe(F.col("_hs")) & (F.col("size") == F.col("_hz"))).select(F.col("source").alias("_rs"), F.col("size").alias("_rz"), "source_size", "target", "rate", "before", "sum", "slices"))
    cells = groups.join(rates, F.col("source").eqNullSafe(F.col("_rs")) & (F.col("size") == F.col("_rz"))).drop("_rs", "_rz").withColumn("slice", F.pmod(F.xxhash64("doc_id"), "slices"))
    earlier = W.partitionBy("source", "size").orderBy("slice").rowsBetween(W.unboundedPreceding, -1)
    base = cells.groupBy("source", "size", "slice").agg(F.sum("m").alias("k")).select(F.col("source").alias("_cs"), F.col("size").alias("_cz"), F.col("slice").alias("_cl"), F.coalesce(F.sum("k").over(earlier), F.lit(0)).alias("base"))
    in_cell = W.partitionBy("source", "size", "slice").orderBy(F.xxhash64("doc_id", F.lit(1)), "doc_id").rowsBetween(W.unboundedPreceding, -1)
    placed = (
        cells.withColumn("own", F.coalesce(F.sum("m").over(in_cell), F.lit(0)))
        .join(base, F.col("source").eqNullSafe(F.col("_cs")) & (F.col("size") == F.col("_cz")) & (F.col("slice") == F.col("_cl")))
        .withColumn("rank", F.col("base") + F.col("own"))
        .select("doc_id", "source", "size", "source_size", "target", "rate", "before", "sum", "rank", "m")
    )
    many = placed.where(F.col("m") > 1).withColumn("part", F.explode(F.sequence(F.lit(0), F.floor((F.col("m") - 1) / chunk))))
    many = many.repartition("source", "size", "rank", "part").withColumn("k", F.explode(F.sequence(F.col("part") * chunk + 1, F.least(F.col("m"), (F.col("part") + 1) * chunk)))).drop("part")
    rows = placed.where(F.col("m") == 1).withColumn("k", F.lit(1).cast("bigint")).unionByName(many)
    at = lambda k: F.floor(F.col("sum") + (F.col("rank") + k) * F.col("rate") + 0.5)
    taken = materialise(rows.select("doc_id", "source", "size", "source_size", "target", "rate", (F.col("before") + F.col("rank") + F.col("k")).alias("place"), F.when(F.col("size") > 0, at(F.col("k")) - at(F.col("k") - 1)).otherwise(0).alias("copies")))
    return settled(taken)


def settled(taken: DataFrame, most: int = 4) -> DataFrame:
    """Cut copies for up to `most` documents a source, those of the most room, so that its words meet its target. Candidates
    are one document by (source, size, copies), so a small table decides."""
    kinds = taken.groupBy("source", "size", "copies").agg(F.count(F.lit(1)).alias("n"), F.min("place").alias("place"), F.first("target").alias("target"))
    off = kinds.groupBy("source").agg((F.round(F.first("target")).cast("bigint") - F.sum(F.col("n") * F.col("size") * F.col("copies"))).alias("off")).where("off <> 0")
    room = F.when(F.col("off") > 0, (2 - F.col("copies")) * F.col("size")).otherwise(F.col("copies") * F.col("size"))
    order = W.partitionBy("source").orderBy(F.col("room").desc(), "place")
    spent = F.coalesce(F.sum("room").over(order.rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    give = F.signum("off") * F.greatest(F.lit(0), F.least(F.col("room"), F.abs("off") - F.col("spent")))
    chosen = (
        kinds.join(off.withColumnRenamed("source", "_k"), F.col("source").eqNullSafe(F.col("_k")))
        .withColumn("room", room).withColumn("rank", F.row_number().over(order)).withColumn("spent", spent)
        .where(F.col("rank") <= most).select(F.col("source").alias("_o"), F.col("place").alias("_p"), give.cast("bigint").alias("change"))
    )
    words = (F.col("copies") * F.col("size") + F.coalesce("change", F.lit(0))).cast("bigint")
    out = taken.join(chosen, F.col("source").eqNullSafe(F.col("_o")) & (F.col("place") == F.col("_p")), "left").withColumn("taken", words)
    whole = F.when(F.col("size") > 0, F.floor(F.col("taken") / F.col("size"))).otherwise(F.lit(0))
    return out.select("doc_id", "source", "size", "source_size", "target", "rate", "taken", whole.alias("copies"))


def digest(docs: DataFrame) -> DataFrame:
    return mix(docs).select("doc_id", "size", "source_size", F.col("target").cast("double").alias("target"), "taken", "copies", "rate")
