"""Token files: frequency-ranked ids, each in 1 to 4 bytes, with the byte counts in a separate control stream.

File format: Parquet files below one folder, a row per block of whole documents. Columns: ``part`` (number of the range
partition) and ``block`` (number within it) order the blocks; ``doc_ids`` and ``lengths`` are little-endian int64 and
uint32 arrays; ``control`` has two bits per value (bytes minus one, four values a byte, first value in the low bits);
``data`` has the values' low bytes, little end first. A value is the rank of a token id by corpus frequency (ties by id),
so the most frequent 256 ids take one byte. The ranking stands beside the blocks in the folder ``ranks``.
Any store that Spark writes will do, and task retries replace whole files.

Nulls in the text count as empty; such a document has the end id alone. A null doc_id is written as the smallest possible
id and comes back as null. Repeated rows are written each; equal ids (null ones too) are ordered by the checksum of their
tokens, and however many they are, they are dealt to as many tasks as their share. An empty table gives an empty result;
extra columns are not read, so clashing names cannot matter.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridjoin.llm.encoding import encoder
from gridjoin.llm.storage import new_path, stored
from gridjoin.llm.textbatch import by_bytes

BLOCK_IDS = 1 << 18
BATCH_BYTES = 4 << 20
NO_ID = -(2**63)

# For every control byte: the bytes of its four values.
WIDTHS = ((np.arange(256)[:, None] >> np.array([0, 2, 4, 6]) & 3) + 1).astype(np.uint8)


def encode_values(values: np.ndarray) -> tuple[bytes, bytes]:
    """Control bytes and data bytes of unsigned values below 2**32."""
    widest = 2 if int(values.max(initial=0)) <= 0xFFFF else 4
    v = values.astype("<u2" if widest == 2 else "<u4")
    used = np.ones((len(v), widest), bool)
    for k in range(1, widest):
        used[:, k] = v >= 1 << 8 * k
    padded = np.zeros((-(-len(v) // 4), 4), np.uint8)
    padded.reshape(-1)[: len(v)] = used[:, 1:].sum(1, dtype=np.uint8) if widest == 4 else used[:, 1]
    control = padded[:, 0] | padded[:, 1] << 2 | padded[:, 2] << 4 | padded[:, 3] << 6
    return control.tobytes(), v.view(np.uint8).reshape(-1, widest)[used].tobytes()


def decode_values(control: bytes, data: bytes, n: int) -> np.ndarray:
    """The ``n`` values: widths by table lookup, then one gather for each byte position that occurs."""
    width = WIDTHS[np.frombuffer(control, np.uint8)].reshape(-1)[:n]
    source = np.frombuffer(data, np.uint8)
    first = np.cumsum(width, dtype=np.int64) - width
    out = source[first].astype(np.uint32)
    for k in range(1, int(width.max(initial=1))):
        more = np.flatnonzero(width > k)
        out[more] |= source[first[more] + k].astype(np.uint32) << np.uint32(8 * k)
    return out


def token_frequencies(blocks: DataFrame, kind: str) -> DataFrame:
    """(id, n) over encoded blocks, counted per task first: at most a row for each id of the vocabulary and task."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(0, np.int64)
        for batch in batches:
            for packed in batch.column(0).to_pylist():
                here = np.bincount(np.frombuffer(packed, kind), minlength=len(total))
                here[: len(total)] += total
                total = here
        live = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(live, pa.int64()), pa.array(total[live], pa.int64())], names=["id", "n"])

    return blocks.select("packed").mapInArrow(count, "id long, n long").groupBy("id").agg(F.sum("n").alias("n"))


def encoded_blocks(df: DataFrame, vocabulary: str, end_id: int, id_col: str, text_col: str, block_ids: int, kind: str) -> DataFrame:
    """Blocks of whole documents in ascending order of the id, with the vocabulary's own ids: each text is encoded once, here."""
    spark = df.sparkSession

    def encode(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = encoder(vocabulary)
        for batch in by_bytes(batches, limit=BATCH_BYTES):
            ids, n = tool.ids(batch.column("text"))
            whole = np.insert(ids, np.cumsum(n), end_id).astype(kind).tobytes()
            ends = np.concatenate([[0], np.cumsum(n + 1)]) * np.dtype(kind).itemsize
            packed = [whole[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]
            tie = np.array([zlib.crc32(x) for x in packed], np.int64)
            lane = lanes_of(batch.column("doc_id").to_numpy(), tie, bounds)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(tie), pa.array(lane, pa.int32()), pa.array(packed, pa.binary())], names=["doc_id", "tie", "lane", "packed"])

    def pack(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, block, docs, held, size = TaskContext.get().partitionId(), 0, [], [], 0
        width = np.dtype(kind).itemsize

        def flush() -> pa.RecordBatch:
            row = [part, block, np.array(docs, "<i8").tobytes(), np.array([len(x) // width for x in held], "<u4").tobytes(), b"".join(held)]
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, (pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary()), strict=True)], names=["part", "block", "doc_ids", "lengths", "packed"])

        for batch in batches:
            for doc, packed in zip(batch.column("doc_id").to_pylist(), batch.column("packed").to_pylist(), strict=True):
                if held and size + len(packed) > block_ids * width:
                    yield flush()
                    block, docs, held, size = block + 1, [], [], 0
                docs.append(doc)
                held.append(packed)
                size += len(packed)
        if held:
            yield flush()

    narrow = df.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    # The range bounds come from the id column alone, so finding them encodes nothing.
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    found = narrow.select("doc_id").stat.approxQuantile("doc_id", [k / parts for k in range(1, parts)], 0.2 / parts) if parts > 1 else []
    bounds = np.array(sorted(int(b) for b in found), np.int64)
    lanes = narrow.mapInArrow(encode, "doc_id long, tie long, lane int, packed binary")
    ordered = lanes.repartitionById(len(bounds) + 1, F.col("lane")).sortWithinPartitions("doc_id", "tie")
    return ordered.select("doc_id", "packed").mapInArrow(pack, "part int, block int, doc_ids binary, lengths binary, packed binary")


def lanes_of(key: np.ndarray, tie: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Range partition of each (key, tie). Lanes ascend with the pair; a key that is several bounds at once, as it has that
    share of the rows, fills the lanes between them by its ties (32 bits)."""
    low, high = np.searchsorted(bounds, key, "left"), np.searchsorted(bounds, key, "right")
    return low + (tie * (high - low + 1) >> 32)


def write_token_files(df: DataFrame, path: str, vocabulary: str, end_id: int, id_col: str = "doc_id", text_col: str = "text", block_ids: int = BLOCK_IDS) -> None:
    """Encode every row and write blocks to ``path``/blocks in ascending order of ``id_col``, and the ranks to ``path``/ranks."""
    spark = df.sparkSession
    kind = "<u2" if max(encoder(vocabulary).tokenizer.get_vocab_size(with_added_tokens=True), end_id + 1) <= 1 << 16 else "<u4"
    blocks = stored(encoded_blocks(df, vocabulary, end_id, id_col, text_col, block_ids, kind), "token-blocks")
    # The vocabulary bounds this table (49,408 rows here), whatever the corpus.
    token_frequencies(blocks, kind).coalesce(1).write.parquet(f"{path}/ranks")
    order = read_ranks(spark, path)
    rank = np.zeros(int(order.max(initial=0)) + 1, np.uint32)
    rank[order] = np.arange(len(order), dtype=np.uint32)

    def recode(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                ids = np.frombuffer(row["packed"], kind)
                control, data = encode_values(rank[ids])
                values = [row["part"], row["block"], row["doc_ids"], row["lengths"], len(ids), control, data]
                yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(values, (pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.int64(), pa.binary(), pa.binary()), strict=True)], names=["part", "block", "doc_ids", "lengths", "n_ids", "control", "data"])

    blocks.mapInArrow(recode, "part int, block int, doc_ids binary, lengths binary, n_ids long, control binary, data binary").write.option("compression", "zstd").parquet(f"{path}/blocks")


def read_ranks(spark: SparkSession, path: str) -> np.ndarray:
    """Token id of each rank; as long as the vocabulary at most."""
    rows = spark.read.parquet(f"{path}/ranks").orderBy(F.desc("n"), "id").select("id").toPandas()
    return rows["id"].to_numpy(np.uint32)


def read_token_files(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of each document, decoded from the files."""
    order = read_ranks(spark, path)
    blocks = spark.read.parquet(f"{path}/blocks")
    # Offsets in two steps: the parts' totals (as many rows as parts), then blocks within a part.
    totals = blocks.groupBy("part").agg(F.sum("n_ids").alias("part_ids"))
    before = totals.withColumn("part_start", F.sum("part_ids").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1))).select("part", F.coalesce("part_start", F.lit(0)).alias("part_start"))
    index = blocks.select("part", "block", "n_ids").withColumn("in_part", F.sum("n_ids").over(Window.partitionBy("part").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)))
    placed = index.join(before, "part").select("part", "block", (F.coalesce("in_part", F.lit(0)) + F.col("part_start")).alias("start"))

    def decode(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                n = np.frombuffer(row["lengths"], "<u4").astype(np.int64)
                ids = order[decode_values(row["control"], row["data"], row["n_ids"])].astype("<u4")
                whole, ends = ids.tobytes(), np.concatenate([[0], np.cumsum(n)])
                crc = [zlib.crc32(whole[4 * a : 4 * b]) for a, b in zip(ends[:-1], ends[1:], strict=True)]
                docs = np.frombuffer(row["doc_ids"], "<i8")
                yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64(), mask=docs == NO_ID), pa.array(np.full(len(n), row["part"]), pa.int32()), pa.array(np.full(len(n), row["block"]), pa.int32()), pa.array(ends[:-1], pa.int64()), pa.array(n, pa.int64()), pa.array(crc, pa.int64())], names=["doc_id", "part", "block", "within", "n_tokens", "ids_crc32"])

    docs = blocks.mapInArrow(decode, "doc_id long, part int, block int, within long, n_tokens long, ids_crc32 long")
    return docs.join(placed, ["part", "block"]).select("doc_id", (F.col("start") + F.col("within")).alias("start"), "n_tokens", "ids_crc32")


def token_output(spark: SparkSession, docs: DataFrame, vocabulary: str = "word_bpe_49k.json", end_id: int = 2, path: str | None = None) -> DataFrame:
    """Write ``docs`` as token files (in the shared folder unless ``path`` is given) and return what they hold."""
    path = path or new_path(spark, "token-files")
    write_token_files(docs, path, vocabulary, end_id)
    return read_token_files(spark, path)


def op7_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_output(spark, spark.read.parquet(f"{sf_dir}/documents.parquet"))
