"""What the corpus operators share: table access, word splitting and Arrow plumbing."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

# fixed values: word separators (space, tab, line feed, vertical tab, form feed, carriage return)
BLANKS = "\x20\x09\x0a\x0b\x0c\x0d"
WORD = r"[^\x20\x09-\x0D]+"
GAP = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(column: str = "text") -> Column:
    """Null texts count as empty."""
    return F.coalesce(F.col(column), F.lit(""))


def word_list(column: Column) -> Column:
    """Words as an array; the split leaves an empty string at either end, which is dropped."""
    return F.filter(F.split(column, GAP), lambda w: w != "")


def whole_rows(docs: DataFrame, *keep: Column | str) -> DataFrame:
    """Each row as one struct `_row` beside the columns of `keep`, so that no name of docs clashes with an inner one."""
    return docs.select(*keep, F.struct("*").alias("_row"))


def beside_texts(ids: DataFrame, most: int = 2_000_000) -> DataFrame:
    """Labelled ids for a join with texts: up to `most` are broadcast, so that no text is moved, more are left to Spark."""
    return F.broadcast(ids) if ids.limit(most + 1).count() <= most else ids


def words_of(raw: bytes) -> list[bytes]:
    """bytes.split() cuts at exactly the six ASCII blanks above."""
    return raw.split()


def map_arrow(df: DataFrame, schema: T.StructType, step: Callable[[Iterator[pa.RecordBatch]], Iterator[dict | pa.RecordBatch]]) -> DataFrame:
    """mapInArrow where the step may yield plain column dicts; empty results keep their schema."""
    target = to_arrow_schema(schema)

    def run(batches):
        for out in step(batches):
            if isinstance(out, dict):
                out = pa.RecordBatch.from_arrays([pa.array(out[f.name], type=f.type) for f in target], schema=target)
            yield out

    return df.mapInArrow(run, schema)


def kind_of(ddl: str) -> T.DataType:
    return T._parse_datatype_string(ddl)


def struct(**kinds: str) -> T.StructType:
    return T.StructType([T.StructField(k, kind_of(v)) for k, v in kinds.items()])


def extended(schema: T.StructType, name: str, ddl: str) -> T.StructType:
    return T.StructType([*schema.fields, T.StructField(name, kind_of(ddl))])
