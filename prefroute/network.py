"""Road networks: vertices, directed segments, and what follows from them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TOY = [(12, 1, 2, 4.0), (13, 1, 3, 2.0), (24, 2, 4, 3.0), (34, 3, 4, 2.0), (35, 3, 5, 6.0), (46, 4, 6, 3.0), (56, 5, 6, 2.0), (25, 2, 5, 5.0)]
SEGMENTS = "seg int, start int, end int, length_m double"


def toy(spark: SparkSession) -> DataFrame:
    """Six vertices, eight one-way segments."""
    return spark.createDataFrame(TOY, SEGMENTS)


def seg_type(width: int) -> str:
    """The type of a lattice's segment ids: int as long as width^4 fits, else bigint."""
    return "int" if width**4 < 2**31 else "bigint"


def lattice(spark: SparkSession, width: int, length_m: float | None = None) -> DataFrame:
    """A square lattice, a segment each way between neighbours; seg = width^2 * start + end."""
    n = width * width
    v = spark.range(n).select(F.col("id").cast("int").alias("start"))
    x, y = F.col("start") % width, F.floor(F.col("start") / width).cast("int")
    steps = F.array(*[F.struct((x + a).alias("x"), (y + b).cast("int").alias("y")) for a, b in ((1, 0), (-1, 0), (0, 1), (0, -1))])
    inside = (F.col("s.x") >= 0) & (F.col("s.x") < width) & (F.col("s.y") >= 0) & (F.col("s.y") < width)
    e = v.withColumn("s", F.explode(steps)).where(inside).withColumn("end", (F.col("s.y") * width + F.col("s.x")).cast("int"))
    length = F.lit(float(length_m)) if length_m else (100 + (7919 * F.least("start", "end").cast("bigint") + 104729 * F.greatest("start", "end").cast("bigint")) % 97).cast("double")
    return e.select((n * F.col("start").cast(seg_type(width)) + F.col("end")).cast(seg_type(width)).alias("seg"), "start", "end", length.alias("length_m"))


def vertices(segments: DataFrame) -> DataFrame:
    return segments.select(F.col("start").alias("v")).union(segments.select("end")).distinct()


def line_graph(segments: DataFrame, u_turn: bool = True) -> DataFrame:
    """(a, b) for each segment b that starts where segment a ends."""
    a, b = segments.select(F.col("seg").alias("a"), F.col("end").alias("v"), F.col("start").alias("back")), segments.select(F.col("seg").alias("b"), F.col("start").alias("v"), F.col("end").alias("to"))
    pairs = a.join(b, "v")
    return (pairs if u_turn else pairs.where("to <> back")).select("a", "b")


def validate_network(segments: DataFrame, known: DataFrame | None = None) -> DataFrame:
    """Rows (problem, seg) for repeated ids, loops, lengths that are not positive, and ends that are not in `known` (v)."""
    repeated = segments.groupBy("seg").count().where("count > 1").select(F.lit("repeated").alias("problem"), "seg")
    out = repeated.unionByName(segments.where("start = end").select(F.lit("loop").alias("problem"), "seg")).unionByName(segments.where("not coalesce(length_m > 0, false)").select(F.lit("length").alias("problem"), "seg"))
    if known is not None:
        for side in ("start", "end"):
            out = out.unionByName(segments.join(known.select(F.col("v").alias(side)), side, "left_anti").select(F.lit(f"no {side}").alias("problem"), "seg"))
    return out


def network_profile(segments: DataFrame, known: DataFrame | None = None) -> DataFrame:
    """One row: segments, vertices, isolated (vertices of `known` without a segment), length_m."""
    used = vertices(segments)
    isolated = known.join(used, "v", "left_anti").agg(F.count(F.lit(1)).alias("isolated")) if known is not None else segments.sparkSession.range(1).select(F.lit(0).cast("bigint").alias("isolated"))
    return segments.agg(F.count(F.lit(1)).alias("segments"), F.sum("length_m").alias("length_m")).join(used.agg(F.count(F.lit(1)).alias("vertices"))).join(isolated)
