"""Pieces shared by the training-data operators: shared-folder tables, byte-level
word splitting on Arrow buffers, and the null rules every operator follows.

Null rules: a null text is an empty text; a null doc_id is kept as null and is
one document id of its own; columns besides the ones an operator asks for are
never read, so clashing names in the input cannot reach its plan.
"""

from __future__ import annotations

import atexit
import ctypes
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

CHUNK_BYTES = 2 << 20
_U = np.uint64
_P = _U(0x9E3779B97F4A7C15 | 1)
_P_INV = _U(pow(int(_P), -1, 1 << 64))


# ---------------------------------------------------------------- shared tables
def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, or (local runs
    only, where it is unset) a folder of our own."""
    got = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if got:
        return got.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    own = tempfile.mkdtemp(prefix="kwtrees-")
    spark.sparkContext.setCheckpointDir(own)
    return (spark.sparkContext.getCheckpointDir() or own).rstrip("/")


def table_path(spark: SparkSession, what: str) -> str:
    path = f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"
    atexit.register(_remove, spark, path)
    return path


def _remove(spark: SparkSession, path: str) -> None:
    sc = spark.sparkContext
    if sc._jsc is None:
        return
    try:
        hadoop = sc._jvm.org.apache.hadoop.fs.Path(path)
        hadoop.getFileSystem(sc._jsc.hadoopConfiguration()).delete(hadoop, True)
    except Exception:  # the session may be closing; the folder is only scratch
        return


def materialize(df: DataFrame, what: str, codec: str = "zstd") -> DataFrame:
    """Cut the lineage: write df to the shared folder and read it back. A lost
    executor then costs a re-read, not a recomputation."""
    path = table_path(df.sparkSession, what)
    df.write.option("compression", codec).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def bound_batches(spark: SparkSession) -> None:
    """Rows per Arrow batch, unless the session already has a value of its own:
    texts are long, and a worker holds several batches at once."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if spark.conf.get(name) == "10000":
        spark.conf.set(name, "2000")


def id_text(docs: DataFrame) -> DataFrame:
    """doc_id and text only; null text is empty."""
    bound_batches(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"),
                       F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))


# ------------------------------------------------------------------- word arrays
def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over 64 output bits."""
    x = x ^ (x >> _U(31))
    x = x * _U(0x7FB5D329728EA185)
    x = x ^ (x >> _U(27))
    x = x * _U(0x81DADEF4BC2DD44D)
    return x ^ (x >> _U(33))


class Powers:
    """Powers of an odd base and of its inverse modulo 2**64, grown on demand."""

    def __init__(self) -> None:
        self.up = np.ones(1, _U)
        self.down = np.ones(1, _U)

    def reach(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, CHUNK_BYTES + 4096)
            for name, base in (("up", _P), ("down", _P_INV)):
                out = np.full(size, base, _U)
                out[0] = 1
                setattr(self, name, np.multiply.accumulate(out))
        return self.up, self.down


_POWERS = Powers()


def byte_table(words: str) -> np.ndarray:
    """Which of the 256 byte values belong to a word. ``alnum``: digits, a-z and
    all bytes of non-ASCII characters; ``space``: all but ASCII white space."""
    out = np.zeros(256, bool)
    if words == "alnum":
        out[0x30:0x3A] = out[0x61:0x7B] = out[0x80:] = True
    else:
        out[:] = True
        out[[0x20, *range(0x09, 0x0E)]] = False
    return out


LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32
TABLES = {k: byte_table(k) for k in ("alnum", "space")}


def _sums(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    up, down = _POWERS.reach(len(data) + 1)
    sums = np.zeros(len(data) + 1, _U)
    np.cumsum((data.astype(_U) + _U(1)) * up[: len(data)], out=sums[1:])
    return sums, down


def range_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hashes of byte ranges."""
    sums, down = _sums(data)
    return mix((sums[end] - sums[start]) * down[start] + (end - start).astype(_U))


def split_words(texts: list[bytes], kind: str, lower: bool = True, stems: tuple[int, ...] = ()):
    """Word hashes of many texts at once.

    Returns (hash, doc, start, end, first): per word its 64-bit hash, its text's
    index and its byte range in the text; ``first`` has the first word of each
    text and one entry more. With ``stems``, a list of the hashes of each word's
    first so many letters follows. All work is on byte arrays, so the cost does not
    depend on how many texts there are.
    """
    data = np.frombuffer(b" ".join(texts) + b" ", np.uint8)
    if lower:
        data = LOWER[data]
    sizes = np.fromiter(map(len, texts), np.int64, len(texts))
    begin = np.concatenate(([0], np.cumsum(sizes + 1)))
    inside = TABLES[kind][data]
    edge = np.flatnonzero(np.diff(np.concatenate(([False], inside)).astype(np.int8)))
    start, end = edge[0::2], edge[1::2]
    sums, down = _sums(data)
    of = lambda to: mix((sums[to] - sums[start]) * down[start] + (to - start).astype(_U))
    h = of(end)
    first = np.searchsorted(start, begin)
    doc = np.repeat(np.arange(len(texts)), np.diff(first))
    out = (h, doc, start - begin[doc], end - begin[doc], first)
    if not stems:
        return out
    letter = (data & 0xC0) != 0x80
    at, number = np.append(np.flatnonzero(letter), len(data)), np.cumsum(letter) - 1
    return (*out, [of(np.minimum(end, at[np.minimum(number[start] + n, len(at) - 1)])) for n in stems])


def _give_back() -> None:
    """Return memory that a reused worker has freed but still holds."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        return


#: Called when a reused worker begins with something else: frees remembered pieces.
FORGET: list = []


def chunks(batches: Iterator[pa.RecordBatch], limit: int = CHUNK_BYTES, text: str = "text", remember: bool = False):
    """Re-cut Arrow batches so that each piece has about ``limit`` bytes of text
    (one text of more is a piece of its own): bounds a worker's memory."""
    if not remember:
        for forget in FORGET:
            forget()
        _give_back()
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy(zero_copy_only=False)
        cut = np.cumsum(sizes) // limit
        at = [0, *(np.flatnonzero(np.diff(cut)) + 1), batch.num_rows]
        for a, b in zip(at, at[1:]):
            if b > a:
                yield batch.slice(a, b - a)


def utf8(column: pa.Array) -> list[bytes]:
    return pc.fill_null(column.cast(pa.binary()), b"").to_pylist()


def batch_of(schema: pa.Schema, *columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(
        [c if isinstance(c, pa.Array) else pa.array(c, type=f.type) for c, f in zip(columns, schema)], schema=schema)
