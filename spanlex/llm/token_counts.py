"""Tokens per document of flat token files that have no index, by separator scan.

A flat file is raw bytes: token ids as big-endian integers of `width` bytes, each document ended by
a separator, nothing else. Any program can map such a file; Spark writes and reads it with its own
sources, wherever the files are. Separators are the integers of SEPARATORS, larger than any id.

Files are read as rows of blocks, byte ranges of fixed size in which documents start and end
anywhere. Each block is scanned on its own with one vectorised comparison. Of what that gives only
sums are scanned: the number of ids, of separators, and the ids after the last one. An exclusive
prefix scan in two levels (groups of GROUP blocks of a file, then the blocks of a group) tells how
many ids of an open document each block takes over, and where its documents stand in the file.

A file of odd bytes is an error (ValueError), null data is an empty block, and an open document at
the end of a file is counted if it holds ids. Empty documents count as 0. Files are independent;
block numbers need not be dense. Null texts are empty, null ids stay null, repeated rows are
documents of their own, very long documents span blocks, and an empty table gives no rows. Other
columns, whatever their names, aren't looked at. A file is read in one piece by Spark's source for
binary files, which bounds it by 2 GB; write_flat starts a new one at `file_bytes`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import bpe, common

BLOCK_BYTES, FILE_BYTES, GROUP = 1 << 16, 16 << 20, 256
# The separator of ids of two and of four bytes. As bytes each is one character of UTF-8, so the line separator
# of Spark's text writer puts it after every row.
SEPARATORS = {2: 0xC480, 4: 0xF0908080}
SCAN = "file string, block long, n long, seps long, head long, tail long, inner array<int>"


def width_of(n_ids: int) -> int:
    """Bytes of an id in files of a vocabulary of this size."""
    return 2 if n_ids <= SEPARATORS[2] else 4


def scan(blocks: DataFrame, width: int = 2) -> DataFrame:
    """Per block (file, block, data): ids, separators, ids up to the first separator, ids after the last, and the lengths in between."""
    separator = SEPARATORS[width]

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        rows = []
        for f, b, data in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
            data = data or b""
            if len(data) % width:
                raise ValueError(f"block {b} of file {f} ends within an id")
            ids = np.frombuffer(data, f">u{width}")
            at = np.flatnonzero(ids == separator)
            head, tail = (int(at[0]), len(ids) - 1 - int(at[-1])) if len(at) else (len(ids), len(ids))
            rows.append((str(f), b, len(ids), len(at), head, tail, (np.diff(at) - 1).tolist()))
        return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), [pa.string(), *[pa.int64()] * 5, pa.list_(pa.int32())], strict=True)], names=["file", "block", "n", "seps", "head", "tail", "inner"])

    return common.map_texts(common.plain(blocks, "file", "block", "data"), run, SCAN)


def carries(sums: DataFrame, group: int = GROUP) -> DataFrame:
    """sums (file, block, n, seps, tail) with carry, the ids of the document that is open before a block, and ends, the documents
    that ended before it; and whether the block is the last of its file."""
    rows = sums.withColumn("g", F.floor(F.col("block") / group))
    outer = Window.partitionBy("file").orderBy("g")
    w = Window.partitionBy("file", "g").orderBy("block")
    before = lambda win: win.rowsBetween(Window.unboundedPreceding, -1)
    upto = lambda win: win.rowsBetween(Window.unboundedPreceding, 0)
    # Ids up to the last separator: all ids so far less those after it. `closed` is that number at the latest block with one.
    own = rows.withColumn("upto", F.when(F.col("seps") > 0, F.sum("n").over(upto(w)) - F.col("tail")))
    level = own.groupBy("file", "g").agg(F.sum("n").alias("gn"), F.sum("seps").alias("gs"), F.max("upto").alias("gu"))
    level = level.withColumn("n0", F.coalesce(F.sum("gn").over(before(outer)), F.lit(0)))
    level = level.withColumns({"s0": F.coalesce(F.sum("gs").over(before(outer)), F.lit(0)), "u0": F.coalesce(F.max(F.col("n0") + F.col("gu")).over(before(outer)), F.lit(0)), "lastg": F.lead("g").over(outer).isNull()})
    both = own.join(level.select("file", "g", "n0", "s0", "u0", "lastg"), ["file", "g"])
    total = F.col("n0") + F.coalesce(F.sum("n").over(before(w)), F.lit(0))
    closed = F.coalesce(F.col("n0") + F.max("upto").over(before(w)), F.col("u0"))
    ends = F.col("s0") + F.coalesce(F.sum("seps").over(before(w)), F.lit(0))
    last = F.col("lastg") & F.lead("block").over(w).isNull()
    return both.select("file", "block", (total - closed).alias("carry"), ends.alias("ends"), last.alias("last"))


def count_tokens(blocks: DataFrame, width: int = 2, group: int = GROUP) -> DataFrame:
    """(file, ordinal, n_tokens) of every document of every file, of blocks (file, block, data)."""
    part = common.cut(scan(blocks, width))
    done = part.join(carries(part.drop("inner", "head"), group), ["file", "block"])
    none = F.array().cast("array<long>")
    first = F.when(F.col("seps") > 0, F.array((F.col("carry") + F.col("head")).cast("long"))).otherwise(none)
    left = F.when(F.col("seps") > 0, F.col("tail")).otherwise(F.col("carry") + F.col("n"))
    open_end = F.when(F.col("last") & (left > 0), F.array(left.cast("long"))).otherwise(none)
    lengths = F.concat(first, F.col("inner").cast("array<long>"), open_end)
    return done.select("file", "ends", F.posexplode(lengths).alias("k", "n_tokens")).select("file", (F.col("ends") + F.col("k")).alias("ordinal"), "n_tokens")


def read_flat(spark: SparkSession, path: str, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(file, block, data) of all flat files under path; file is the path. Blocks hold whole ids if block_bytes is a multiple of their width."""
    files = spark.read.format("binaryFile").option("recursiveFileLookup", True).load(path).where("length > 0").select(F.col("path").alias("file"), "content", "length")
    at = F.explode(F.sequence(F.lit(0), F.floor((F.col("length") - 1) / block_bytes).cast("int")))
    return files.withColumn("block", at).select("file", F.col("block").cast("long").alias("block"), F.substring(F.col("content"), F.col("block") * block_bytes + 1, F.lit(block_bytes)).alias("data"))


def write_flat(docs: DataFrame, path: str, vocabulary: str | None = None, pattern: str | None = None, file_bytes: int = FILE_BYTES, text: str = "text", doc_id: str = "doc_id") -> int:
    """Encode docs into flat files under path/kind=tokens, and the ids of each file's documents, as 8-byte integers, under path/kind=ids.

    Returns the width of an id. A null document id is written as the least integer. A file ends with the document that fills it.
    """
    spark = docs.sparkSession
    common.ship(spark)
    shared = bpe.Shared(spark, vocabulary or bpe.default_vocabulary()[0], pattern or bpe.default_vocabulary()[1])
    width = width_of(shared.n_ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        task, count, ids, held, size = TaskContext.get().partitionId(), 0, [], [], 0
        end = SEPARATORS[width].to_bytes(width, "big")

        def rows() -> pa.RecordBatch:
            file = f"{task:06d}-{count:04d}"
            # The writer adds the last separator.
            return pa.RecordBatch.from_arrays([pa.array(["tokens", "ids"]), pa.array([file, file]), pa.array([end.join(held), np.array(ids, "<i8").tobytes()], pa.binary())], names=["kind", "file", "data"])

        for batch in common.pieces(batches, 256):
            for x, own in zip(batch.column(0).to_pylist(), shared.codec().encode(common.strings(batch.column(1))), strict=True):
                ids.append(-(1 << 63) if x is None else x)
                held.append(np.array(own, f">u{width}").tobytes())
                size += len(held[-1]) + width
                if size >= file_bytes:
                    yield rows()
                    count, ids, held, size = count + 1, [], [], 0
        if ids:
            yield rows()

    files = common.plain(docs, doc_id, text).mapInArrow(run, "kind string, file string, data binary")
    end = SEPARATORS[width].to_bytes(width, "big").decode()
    files.select("kind", "file", F.col("data").cast("string").alias("data")).write.partitionBy("kind", "file").option("lineSep", end).text(path)
    return width


def _name(c: str = "path"):  # noqa: ANN202
    return F.regexp_extract(c, r"file=([0-9]+-[0-9]+)", 1)


def manifest(spark: SparkSession, path: str) -> DataFrame:
    """(file, ordinal, doc_id) of the files that write_flat wrote under path, from path/kind=ids."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        ids = [np.frombuffer(x[: len(x) // 8 * 8], "<i8") for x in batch.column(1).to_pylist()]
        flat = np.concatenate(ids)
        file = np.repeat(np.array(batch.column(0).to_pylist(), object), [len(x) for x in ids])
        return pa.RecordBatch.from_arrays([pa.array(file, pa.string()), pa.array(np.concatenate([np.arange(len(x)) for x in ids])), pa.array(flat, mask=flat == -(1 << 63))], names=["file", "ordinal", "doc_id"])

    files = spark.read.format("binaryFile").option("recursiveFileLookup", True).load(f"{path}/kind=ids")
    return common.map_texts(files.select(_name().alias("file"), "content"), run, "file string, ordinal long, doc_id long", 16)


def document_counts(docs: DataFrame, path: str, text: str = "text", doc_id: str = "doc_id", block_bytes: int = BLOCK_BYTES, file_bytes: int = FILE_BYTES) -> DataFrame:
    """(doc_id, n_tokens) of docs, by way of flat files under path."""
    spark = docs.sparkSession
    width = write_flat(docs, path, text=text, doc_id=doc_id, file_bytes=file_bytes)
    root = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/kind=tokens")
    if not root.getFileSystem(spark._jsc.hadoopConfiguration()).exists(root):  # no rows, no file
        return spark.createDataFrame([], "doc_id long, n_tokens long")
    blocks = read_flat(spark, f"{path}/kind=tokens", block_bytes).withColumn("file", _name("file"))
    return manifest(spark, path).join(count_tokens(blocks, width), ["file", "ordinal"]).select("doc_id", "n_tokens")


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens): documents as flat token files in the shared folder, then the scan of all their blocks."""
    return document_counts(common.table(spark, sf_dir, "documents"), common.new_path(spark, "flat"))
