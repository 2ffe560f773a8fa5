"""Helpers the operators of this subpackage share."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows that Python code holds at once; a batch of Arrow is cut into such pieces.
SLICE_ROWS = 1024

#: Bytes that separate words in every operator here: blank, tab to carriage return.
WORD_BREAKS = "\x20\x09-\x0D"


def ship(spark: SparkSession) -> None:
    """Let Python workers import this package even if it isn't installed there.

    On a cluster the package comes with --py-files; this covers a driver and
    workers that share the checkout.
    """
    root = str(Path(__file__).resolve().parents[2])
    env = spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(":"):
        env["PYTHONPATH"] = ":".join(x for x in (root, env.get("PYTHONPATH", "")) if x)


def shared_dir(spark: SparkSession) -> str:
    """The folder all machines share: spark.checkpoint.dir. Where it is unset, a temporary one in local mode and an error elsewhere."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all machines share")
        if not _OWN:
            _OWN.append(tempfile.mkdtemp(prefix="spanlex-"))
            atexit.register(shutil.rmtree, _OWN[0], ignore_errors=True)
        root = f"file://{_OWN[0]}"
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(root)
    return root


_OWN: list[str] = []


def new_path(spark: SparkSession, name: str) -> str:
    """A path in the shared folder that no other run uses; it goes when the driver ends."""
    folder = f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    files = path.getFileSystem(spark._jsc.hadoopConfiguration())
    files.mkdirs(path)
    files.deleteOnExit(path)
    return f"{folder}/data"


def cut(df: DataFrame) -> DataFrame:
    """Write df to the shared folder and go on from there; Spark removes the files with the last user."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Bytes of such a piece, about; a longer row is a piece of its own.
SLICE_BYTES = 8 << 20


def pieces(batches: Iterator[pa.RecordBatch], rows: int = SLICE_ROWS) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        at = 0
        while at < batch.num_rows:
            n = min(rows, batch.num_rows - at)
            while n > 1 and batch.slice(at, n).nbytes > SLICE_BYTES:
                n = (n + 1) // 2
            yield batch.slice(at, n)
            at += n


def map_texts(df: DataFrame, fn: Callable[[pa.RecordBatch], pa.RecordBatch | None], schema: str, rows: int = SLICE_ROWS) -> DataFrame:
    """Narrow map of fn over pieces of at most `rows` rows."""
    ship(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for piece in pieces(batches, rows):
            out = fn(piece)
            if out is not None and out.num_rows:
                yield out

    return df.mapInArrow(run, schema)


def plain(df: DataFrame, *names: str) -> DataFrame:
    """Only the named columns, found without case and whatever else the table has."""
    return df.select(*[F.col(f"`{n}`") for n in names])


def strings(column: pa.Array) -> list[str]:
    """Values of a string column, null as the empty string."""
    return [x or "" for x in column.to_pylist()]


def groups(batches: Iterator[pa.RecordBatch], key: tuple[str, ...], values: tuple[str, ...]) -> Iterator[list[pa.Array]]:
    """The columns `values` of one group after another, of rows sorted by the integer columns `key`; groups may go on across batches."""
    held, last = [], None
    for batch in batches:
        if not batch.num_rows:
            continue
        by = np.stack([batch.column(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in key], 1)
        cuts = np.concatenate(([0], np.flatnonzero((by[1:] != by[:-1]).any(1)) + 1, [len(by)])).tolist()
        for a, b in zip(cuts, cuts[1:], strict=False):
            if held and last != tuple(by[a]):
                yield [pa.chunked_array(x).combine_chunks() for x in zip(*held, strict=True)]
                held = []
            held.append([batch.column(v).slice(a, b - a) for v in values])
            last = tuple(by[a])
    if held:
        yield [pa.chunked_array(x).combine_chunks() for x in zip(*held, strict=True)]


def in_tiles(rows: DataFrame, key: str, sizes: DataFrame, item: str) -> DataFrame:
    """rows with a and b: the pair of tiles of a key that a row is compared in; sizes has (key, tiles) of keys that are split.

    Rows of other keys have a = b = 0; `item` tells the rows of a key apart. A row of a split key goes to as many pairs as its key has tiles.
    """
    cold = rows.join(sizes, key, "left_anti").withColumns({"a": F.lit(0), "b": F.lit(0)})
    own = F.pmod(F.xxhash64(item, F.lit("tile")), F.col("tiles")).cast("int")
    hot = rows.join(sizes, key).withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)))
    hot = hot.withColumns({"a": F.least("own", "other"), "b": F.greatest("own", "other")}).drop("own", "other", "tiles")
    return cold.unionByName(hot).repartition(key, "a", "b").sortWithinPartitions(key, "a", "b")


def edges(pairs: Iterator[tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
    """Batches (u, v) of arrays of pairs."""
    held, size = [], 0
    for u, v in pairs:
        held.append((u, v))
        size += len(u)
        if size >= 8192:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*held, strict=True)], names=["u", "v"])
            held, size = [], 0
    if size:
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*held, strict=True)], names=["u", "v"])
