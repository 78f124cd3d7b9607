"""Token ids as flat binary files that can be mapped into memory.

A folder has, for each partition of documents in ascending doc_id order, a file of unsigned
ids without any header, of 16 bits or, for vocabularies over 65,536, of 32, a file of 64-bit offsets (where each document begins in that
file, and its end) and one of 64-bit doc_ids; and a table of the parts with the place of each
part's first id in the whole corpus, from prefix sums of their sizes. All numbers
are little-endian. A task names its files by chance and only those of finished tasks are in the
table, so a task that ran twice does no harm.
"""

from __future__ import annotations

import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from condchain.llm.common import filesystem, n_shuffle, shared_folder, small_batches
from condchain.llm.encoding import Encoder

NULL_ID = -(1 << 63)


def write_tokens(docs: DataFrame, tokenizer: str, folder: str | None = None, end_id: int = 2, doc_id: str = "doc_id", text: str = "text", parts: int | None = None) -> str:
    """Writes the ids of all documents and returns the folder.

    Null texts are empty and have the end id only. Null doc_ids come first; rows that share a
    doc_id stand by their texts. An empty table gives a folder without parts.
    """
    spark = docs.sparkSession
    small_batches(spark)
    folder = folder or shared_folder(spark)
    filesystem(folder)[0].create_dir(filesystem(folder)[1])

    def run(batches):
        encode, out = Encoder(tokenizer, end_id), None
        ends, ids = [0], []
        for batch in batches:
            if batch.num_rows and out is None:
                fs, path = filesystem(folder)
                name = uuid.uuid4().hex
                out = fs.open_output_stream(f"{path}/{name}.ids")
            for i, found in zip(batch.column(0).to_pylist(), encode(t.as_py() for t in batch.column(1))):
                out.write(found.tobytes())
                ends.append(ends[-1] + len(found))
                ids.append(NULL_ID if i is None else i)
        if out is not None:
            out.close()
            for kind, values in (("offsets", ends), ("docs", ids)):
                with fs.open_output_stream(f"{path}/{name}.{kind}") as f:
                    f.write(np.array(values, "<i8").tobytes())
            yield pa.RecordBatch.from_pydict({"part": [TaskContext.get().partitionId()], "name": [name], "n_docs": [len(ids)], "n_ids": [ends[-1]], "width": [encode.dtype.itemsize]}, schema=pa.schema([("part", pa.int32()), ("name", pa.string()), ("n_docs", pa.int64()), ("n_ids", pa.int64()), ("width", pa.int32())]))

    plain = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    ordered = plain.repartitionByRange(parts or n_shuffle(spark), "doc_id").sortWithinPartitions("doc_id", "text")
    ordered.mapInArrow(run, "part int, name string, n_docs long, n_ids long, width int").write.parquet(f"{folder}/parts")
    return folder


def parts(spark: SparkSession, folder: str) -> DataFrame:
    """The parts of a folder: part, name, n_docs, n_ids and base, the number of ids before."""
    found = spark.read.schema("part int, name string, n_docs long, n_ids long, width int").parquet(f"{folder}/parts")
    before = F.coalesce(F.sum("n_ids").over(W.orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    return found.withColumn("base", before)


def mapped(folder: str, name: str, width: int):
    """(ids, offsets, doc_ids) of a part; mapped into memory where the folder is a mounted one."""
    fs, path = filesystem(folder)
    from pyarrow import fs as kinds

    if isinstance(fs, kinds.LocalFileSystem):
        read = lambda kind, dtype: np.memmap(f"{path}/{name}.{kind}", dtype, "r")
    else:
        read = lambda kind, dtype: np.frombuffer(fs.open_input_stream(f"{path}/{name}.{kind}").read(), dtype)
    return read("ids", f"<u{width}"), read("offsets", "<i8"), read("docs", "<i8")


def read_tokens(spark: SparkSession, folder: str) -> DataFrame:
    """One row per document, from the files: doc_id, start (ids before it in the corpus), n_tokens, ids_crc32."""
    schema = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])

    def run(batches):
        for batch in batches:
            for name, base, width in zip(*(c.to_pylist() for c in batch.columns)):
                ids, offsets, docs = mapped(folder, name, width)
                for lo in range(0, len(docs), 10_000):
                    at = offsets[lo:lo + 10_001]
                    crc = [zlib.crc32(ids[a:b].astype("<u4")) for a, b in zip(at[:-1], at[1:])]
                    own = np.array(docs[lo:lo + 10_000])
                    yield pa.RecordBatch.from_arrays([pa.array(own, mask=own == NULL_ID), pa.array(at[:-1] + base), pa.array(np.diff(at)), pa.array(crc, pa.int64())], schema=schema)

    named = parts(spark, folder).select("name", "base", "width", "part")
    return named.repartition(n_shuffle(spark), "part").select("name", "base", "width").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")
