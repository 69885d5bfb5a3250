"""Session helpers: local sessions for tests and a shared scratch folder for intermediate tables."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def local_session(cores: str = "4", shuffle: int = 8, memory: str = "8g") -> SparkSession:
    """A session for tests and benches; a cluster brings its own."""
    spark = (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.driver.memory", memory)
        .config("spark.sql.shuffle.partitions", str(shuffle))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor sees: spark.checkpoint.dir. Where it is unset, a fresh local one on a local master (tests),
    and an error on a cluster, whose executors would not see each other's files."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if path:
        return path.rstrip("/")
    jsc = spark.sparkContext._jsc.sc()
    if jsc.getCheckpointDir().isEmpty():
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="prefroute-"))
    return jsc.getCheckpointDir().get().rstrip("/")


def materialise(df: DataFrame) -> DataFrame:
    """Write df as a table in the shared folder and read it again: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/table-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def opened(path: str):
    """A file of the shared folder, for Python in tasks."""
    from pyarrow.fs import FileSystem

    files, name = FileSystem.from_uri(path)
    return files.open_input_file(name)


def reachable(spark: SparkSession) -> bool:
    """Whether Python can open the shared folder."""
    import pyarrow as pa
    from pyarrow.fs import FileSystem, FileType

    try:
        files, name = FileSystem.from_uri(shared_dir(spark))
        return files.get_file_info(name).type != FileType.NotFound
    except (pa.ArrowException, OSError, ValueError):
        return False
