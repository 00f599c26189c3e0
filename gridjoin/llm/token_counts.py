"""Token counts: Arrow batches balanced by bytes, long texts cut at safe boundaries, only lengths leave the worker.

Nulls count as empty texts (0 bytes, 0 tokens); an empty table gives an empty result; repeated rows are counted each;
columns other than the two used are not read, so clashing names cannot matter.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.llm.encoding import encoder
from gridjoin.llm.textbatch import by_bytes

BATCH_BYTES = 4 << 20


def count_tokens(df: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 512) -> DataFrame:
    """(id, n_bytes, n_tokens, over_limit) of every row: bytes of UTF-8, ids without begin or end, n_tokens > limit."""
    narrow = df.select(F.col(id_col).alias(id_col), F.col(text_col).cast("string").alias("text"))
    kind = narrow.schema[id_col].dataType.simpleString()

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = encoder(vocabulary)
        for batch in by_bytes(batches, "text", BATCH_BYTES):
            texts = pc.fill_null(batch.column("text"), "")
            n = pa.array(tool.lengths(texts), pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), pc.binary_length(texts).cast(pa.int64()), n, pc.greater(n, limit)], names=[id_col, "n_bytes", "n_tokens", "over_limit"])

    return narrow.mapInArrow(count, f"`{id_col}` {kind}, n_bytes long, n_tokens long, over_limit boolean")


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet"), "byte_bpe_50k.json")
