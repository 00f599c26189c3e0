"""Tables of intermediate results in the shared folder that the cluster names in ``spark.checkpoint.dir``."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_written: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The shared folder. Only a local session that names none (as in tests) gets one of its own, set once."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        context = spark.sparkContext
        kept = context._jsc.sc().getCheckpointDir()
        if kept.isDefined():
            found = kept.get()
        elif context.master.startswith("local") and not context.master.startswith("local-cluster"):
            context.setCheckpointDir(tempfile.mkdtemp(prefix="gridjoin-"))
            found = context._jsc.sc().getCheckpointDir().get()
        else:
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    return found.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once and read it back: the lineage ends here and lost executors cost nothing before it."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.option("compression", "zstd").parquet(path)
    _written.append(path)
    return spark.read.schema(df.schema).parquet(path)


def tables_so_far() -> int:
    """A mark for ``drop_tables``."""
    return len(_written)


def drop_tables(spark: SparkSession, since: int) -> None:
    """Delete what ``stored`` has written since a mark, except the last. For callers that have stored an operator's result and
    used up the rest, as the pipeline has after each stage."""
    for path in _written[since:-1]:
        folder = spark._jvm.org.apache.hadoop.fs.Path(path)
        folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)
    del _written[since:-1]


def free_name(df: DataFrame, wanted: str) -> str:
    """``wanted``, with underscores after it until ``df`` has no such column (names are compared without case)."""
    taken = {c.lower() for c in df.columns}
    while wanted.lower() in taken:
        wanted += "_"
    return wanted
