"""Token ids as Parquet list columns: dictionary pages, bounded row groups, page indexes, ascending doc_id order."""

from __future__ import annotations

import zlib
from array import array

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..session import ship, shuffle_width
from .tokens import END_ID, encoder, id_lists, only, shared_tokenizer, slices

_SCHEMA = "doc_id long, shard_start long, n_tokens long, ids array<int>"


def write(
    docs: DataFrame,
    path: str,
    tokenizer: str | None = None,
    shards: int | None = None,
    row_group_bytes: int = 64 << 20,
    page_rows: int = 2000,
    id_col: str = "doc_id",
    text_col: str = "text",
) -> None:
    """Encode whole texts and write the files: one shard per range of doc_ids, sorted within.

    Columns: doc_id, shard, shard_start (ids before the document in its shard), n_tokens, ids. The ids column
    is dictionary-encoded and zstd-compressed; small pages with column indexes let a reader fetch some
    documents or only the metadata columns. A null text is empty (its document is the end id alone); null
    doc_ids come first; repeated rows are repeated; other columns are ignored. An empty table makes files
    without rows.
    """
    spark = docs.sparkSession
    ship(spark)
    vocabulary = shared_tokenizer(spark, tokenizer)

    def run(batches):
        encode = encoder(vocabulary.value).encode
        end = array("I", [END_ID]).tobytes()
        done = 0
        for batch in batches:
            for part in slices(batch):
                encoded = [ids + end for ids in encode(part.column(1).to_pylist())]
                counts = [len(ids) // 4 for ids in encoded]
                starts = []
                for n in counts:
                    starts.append(done)
                    done += n
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array(starts, pa.int64()), pa.array(counts, pa.int64()), id_lists(encoded)],
                    names=["doc_id", "shard_start", "n_tokens", "ids"],
                )

    ordered = (
        only(docs, doc_id=F.col(id_col).cast("long"), text=F.col(text_col))
        .repartitionByRange(shards or shuffle_width(spark), "doc_id")
        .sortWithinPartitions("doc_id")
    )
    (
        ordered.mapInArrow(run, _SCHEMA)
        .select("doc_id", F.spark_partition_id().alias("shard"), "shard_start", "n_tokens", "ids")
        .write.option("compression", "zstd")
        .option("parquet.block.size", row_group_bytes)
        .option("parquet.page.row.count.limit", page_rows)
        .option("parquet.enable.dictionary", "true")
        .option("parquet.bloom.filter.enabled#doc_id", "true")
        .parquet(path)
    )


def read(spark: SparkSession, path: str, doc_ids: list[int] | None = None) -> DataFrame:
    """The files with ``start``: how many ids all documents before this one have. One row per shard is summed
    for that, from the metadata columns alone. ``doc_ids`` (a short list) reads only these documents: the condition
    reaches the scan, whose statistics, bloom filters and page indexes skip other row groups and pages."""
    files = spark.read.schema("doc_id long, shard int, shard_start long, n_tokens long, ids array<int>").parquet(path)
    per_shard = files.groupBy("shard").agg(F.sum("n_tokens").alias("n"))
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    bases = per_shard.select("shard", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    wanted = files if doc_ids is None else files.where(F.col("doc_id").isin([int(d) for d in doc_ids]))
    return wanted.join(F.broadcast(bases), "shard").select(
        "doc_id", (F.col("base") + F.col("shard_start")).alias("start"), "n_tokens", "ids"
    )


def checksums(rows: DataFrame) -> DataFrame:
    """``rows`` of :func:`read` with the crc32 of the ids, as little-endian unsigned 32-bit integers, for the ids."""

    def run(batches):
        for batch in batches:
            lists = batch.column("ids")
            data = memoryview(lists.values.buffers()[1]).cast("B") if len(lists.values) else memoryview(b"")
            shift = lists.values.offset
            at = lists.offsets.to_pylist()
            crcs = [zlib.crc32(data[4 * (shift + a) : 4 * (shift + b)]) for a, b in zip(at, at[1:])]
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("start"), batch.column("n_tokens"), pa.array(crcs, pa.int64())],
                names=["doc_id", "start", "n_tokens", "ids_crc32"],
            )

    return rows.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")
