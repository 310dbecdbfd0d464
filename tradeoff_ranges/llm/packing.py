"""Packing by power-of-two decomposition.

A document of n tokens (its ids and an end id) is cut into pieces whose lengths are the
powers of two that n is the sum of, ``limit`` at most, longest first. Every piece is a
sequence of its own, in the bucket of its length: a bucket's pieces make batches without
padding, and no sequence crosses documents. Sequence numbers rise bucket by bucket, so a
range of numbers is a bucket. Cutting needs no other document, so there is no shuffle;
only ``write_buckets`` brings a bucket's pieces together, in files of their own.

Defined results: null and empty texts hold the end id alone; a text of any length is cut
whole; repeated rows and null doc_ids are packed each; an empty table gives no piece;
further columns are not read. Sequence numbers are unique, not dense.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textvec as tv
from .tokens import default_path, encode_lower

VOCABULARY, END_ID, LIMIT = "word_bpe_49k.json", 2, 4096
BUCKET_SHIFT = 57  # row numbers stay below that up to 2^24 partitions


def piece_lengths(n: int, limit: int = LIMIT) -> list[int]:
    """Powers of two, at most ``limit`` (itself one), that add up to n; longest first."""
    rest = n % limit
    return [limit] * (n // limit) + [1 << k for k in range(rest.bit_length() - 1, -1, -1) if rest >> k & 1]


def pieces(docs: DataFrame, path: str | None = None, end_id: int = END_ID, limit: int = LIMIT) -> DataFrame:
    """doc_id, start, length, doc_tokens, ids (little-endian unsigned 32-bit), sequence_id, offset,
    bucket (the length is its power of two)."""
    if limit & (limit - 1) or limit < 1:
        raise ValueError("limit must be a power of two")
    path = path or default_path(VOCABULARY)

    def run(batches):
        for batch in batches:
            texts = tv.text_column(batch, "text")
            for a, b in tv.spans_by_size([len(t) for t in texts]):
                flat, at = encode_lower(texts[a:b], path)
                raw, end = memoryview(np.ascontiguousarray(flat, "<u4").tobytes()), int(end_id).to_bytes(4, "little")
                row, start, length, total, ids = [], [], [], [], []
                for i, (lo, hi) in enumerate(zip(at[:-1].tolist(), at[1:].tolist(), strict=True)):
                    n, s = hi - lo + 1, 0
                    for size in piece_lengths(n, limit):
                        last = s + size == n
                        part = bytes(raw[4 * (lo + s) : 4 * (lo + s + size - last)])
                        row.append(a + i), start.append(s), length.append(size), total.append(n), ids.append(part + end if last else part)
                        s += size
                own = batch.column(0).take(pa.array(row, pa.int64()))
                yield pa.RecordBatch.from_arrays([own, pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(total, pa.int64()), pa.array(ids, pa.binary())], ["doc_id", "start", "length", "doc_tokens", "ids"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    cut = docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, start long, length long, doc_tokens long, ids binary")
    bucket = F.length(F.bin("length")) - 1
    number = F.shiftleft(bucket.cast("long"), BUCKET_SHIFT) + F.monotonically_increasing_id()
    return cut.select("*", number.alias("sequence_id"), F.lit(0).cast("long").alias("offset"), bucket.alias("bucket"))


def digests(cut: DataFrame) -> DataFrame:
    """The pieces with a checksum in place of their ids."""
    return cut.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset", "bucket")


def write_buckets(cut: DataFrame, path: str, files: int | None = None) -> None:
    """Parquet files by bucket; pieces of a bucket are spread over ``files`` tasks by hash."""
    rows = cut.repartition(files, "bucket", F.pmod(F.xxhash64("doc_id", "start"), F.lit(files))) if files else cut
    rows.write.partitionBy("bucket").parquet(path)
