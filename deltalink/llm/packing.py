"""Packing by power-of-two decomposition: every piece is a sequence of its own, so none crosses documents."""

from __future__ import annotations

from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import ship
from .tokens import END_ID, encoder, only, shared_tokenizer, slices

_SCHEMA = "doc_id long, start long, length long, doc_tokens long, ids binary"


def piece_lengths(n: int, longest: int) -> list[int]:
    """``n`` as full pieces of ``longest`` (a power of two) and then its binary digits, largest first."""
    rest = n % longest
    return [longest] * (n // longest) + [1 << k for k in range(longest.bit_length() - 1, -1, -1) if rest >> k & 1]


def pack(docs: DataFrame, tokenizer: str | None = None, longest: int = 2048, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: doc_id, start, length, doc_tokens, ids (little-endian unsigned 32-bit), bucket, sequence_id, offset.

    Each document's ids, ended by id 1, are cut into pieces whose lengths are powers of two up to ``longest``.
    A piece fills a sequence of its length (its bucket), so there is no padding and no shuffle: sequences of
    equal length make the batches of a bucket. sequence_id orders sequences by bucket; it is unique and not
    gapless. A null text is the end id alone, repeated rows are packed again, other columns are ignored, and
    an empty table gives an empty result.
    """
    spark = docs.sparkSession
    ship(spark)
    vocabulary = shared_tokenizer(spark, tokenizer)

    def run(batches):
        encode = encoder(vocabulary.value).encode
        end = array("I", [END_ID]).tobytes()
        for batch in batches:
            for part in slices(batch):
                ids, starts, lengths, totals, pieces = [], [], [], [], []
                for doc_id, text_ids in zip(part.column(0).to_pylist(), encode(part.column(1).to_pylist())):
                    text_ids += end
                    at, n = 0, len(text_ids) // 4
                    for length in piece_lengths(n, longest):
                        ids.append(doc_id)
                        starts.append(at)
                        lengths.append(length)
                        totals.append(n)
                        pieces.append(text_ids[4 * at : 4 * (at + length)])
                        at += length
                columns = [pa.array(x, pa.int64()) for x in (ids, starts, lengths, totals)]
                yield pa.RecordBatch.from_arrays([*columns, pa.array(pieces, pa.binary())], names=[c.split()[0] for c in _SCHEMA.split(", ")])

    pieces = only(docs, doc_id=F.col(id_col).cast("long"), text=F.col(text_col)).mapInArrow(run, _SCHEMA)
    bucket = F.log2("length").cast("int")
    return pieces.withColumn("bucket", bucket).select(
        "doc_id",
        "start",
        "length",
        "doc_tokens",
        "ids",
        "bucket",
        (F.shiftleft(F.col("bucket").cast("long"), 56) + F.monotonically_increasing_id()).alias("sequence_id"),
        F.lit(0).cast("long").alias("offset"),
    )


def write_buckets(packed: DataFrame, path: str) -> None:
    """The sequences in one folder per length."""
    packed.write.partitionBy("bucket").parquet(path)


def unpack_ids(ids: bytes) -> np.ndarray:
    return np.frombuffer(ids, dtype="<u4")
