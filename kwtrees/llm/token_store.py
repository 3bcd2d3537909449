"""Token ids as a compact binary store, in ascending doc_id order.

Ids are renumbered by frequency over the whole corpus, so that the frequent ones
fit one byte, and written in a byte-aligned code whose lengths stand apart from
the data: a control byte holds the byte counts of four values, two bits each.
A reader looks the control byte up in a table of 256 rows and gathers all bytes
of a block with numpy, without a loop over values.

Block layout, little-endian: magic ``KWT1``; number of documents and control
bytes (u32 each) and data bytes (u64); doc ids (i64 each); ids per document
(u32 each); control bytes; data bytes. A document starts at a control byte of its
own; its last one is filled up with zeros. Blocks travel in Parquet as a binary
column, so that any store Spark writes to will do; ``shard`` and ``block`` order
them. A store is a folder of two tables, ``blocks`` and ``ranks`` (rank, id
and how often the id occurs), and is read back from the folder alone.

Defined cases: null text is empty and has only its end id; a null doc_id comes
before all others; repeated rows are stored as often as they occur, documents of
one id in any order, over several shards where they are many; an empty table has no
block.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C
from . import tokens

MAGIC = b"KWT1"
END_ID = 2
#: Ids of a shard, about, and of a block. From MAX_SHARDS on shards grow instead;
#: a shard is sorted with spilling and written block by block, so its size costs
#: time, not memory.
SHARD_IDS = 1 << 21
BLOCK_IDS = 1 << 18
MAX_SHARDS = 1 << 16
NO_ID = np.iinfo(np.int64).min
#: Byte count of each of a control byte's four values.
LENGTHS = np.stack([((np.arange(256) >> (2 * i)) & 3) + 1 for i in range(4)], 1).astype(np.int64)


def encode(values: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Control and data bytes of many documents' values (sizes: values of each),
    and each document's number of control and of data bytes."""
    groups = -(-sizes // 4)
    slot = np.arange(len(values)) + np.repeat(4 * np.concatenate(([0], np.cumsum(groups)[:-1])) - np.concatenate(([0], np.cumsum(sizes)[:-1])), sizes)
    full = np.zeros(4 * int(groups.sum()), np.uint32)
    full[slot] = values
    wide = 2 if not len(full) or int(full.max()) <= 0xFFFF else 4
    n = np.ones(len(full), np.uint8)
    for limit in (0xFF, 0xFFFF, 0xFFFFFF)[: wide - 1]:
        n += full > limit
    code = (n - 1).reshape(-1, 4)
    control = code[:, 0] | code[:, 1] << 2 | code[:, 2] << 4 | code[:, 3] << 6
    data = full.astype(f"<u{wide}").view(np.uint8).reshape(-1, wide)[np.arange(wide, dtype=np.uint8) < n[:, None]]
    per = np.concatenate(([0], np.cumsum(n, dtype=np.int64)))[4 * np.concatenate(([0], np.cumsum(groups)))]
    return control.astype(np.uint8), data, groups, np.diff(per)


def decode(control: np.ndarray, data: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The values that ``encode`` was given."""
    n = LENGTHS[control].ravel()
    at = np.cumsum(n) - n
    padded = np.concatenate((data, np.zeros(4, np.uint8))).astype(np.uint32)
    out = padded[at]
    for i in range(1, int(n.max()) if len(n) else 0):
        out |= np.where(n > i, padded[at + i] << np.uint32(8 * i), np.uint32(0))
    groups = -(-sizes // 4)
    first = 4 * np.concatenate(([0], np.cumsum(groups)[:-1]))
    return out[np.arange(int(sizes.sum())) + np.repeat(first - np.concatenate(([0], np.cumsum(sizes)[:-1])), sizes)]


def block(doc_ids: list, sizes: list[int], control: bytes, data: bytes) -> bytes:
    head = struct.pack("<4sIIQ", MAGIC, len(sizes), len(control), len(data))
    return head + np.array(doc_ids, "<i8").tobytes() + np.array(sizes, "<u4").tobytes() + control + data


def unblock(raw: bytes):
    magic, docs, controls, size = struct.unpack_from("<4sIIQ", raw)
    if magic != MAGIC:
        raise ValueError("not a block of this format")
    at = struct.calcsize("<4sIIQ")
    doc_ids = np.frombuffer(raw, "<i8", docs, at)
    sizes = np.frombuffer(raw, "<u4", docs, at + 8 * docs).astype(np.int64)
    at += 12 * docs
    return doc_ids, sizes, np.frombuffer(raw, np.uint8, controls, at), np.frombuffer(raw, np.uint8, size, at + controls)


def tokenize(docs: DataFrame, tokenizer: str, end_id: int) -> DataFrame:
    """Ids of each text; a task's last row has, instead of a text's, the ids that
    occurred in the task (``seen``) and how often each did (``times``)."""
    schema = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("ids", pa.binary()), ("seen", pa.binary()), ("times", pa.binary())])
    last = np.array([end_id], np.uint16).tobytes()

    def run(batches):
        make = tokens.encoder(tokenizer, "gap").encode
        total = np.zeros(1 << 16, np.int64)
        for batch in C.chunks(batches, remember=True):
            ids = [x + last for x in make(C.utf8(batch.column("text")))]
            total += np.bincount(np.frombuffer(b"".join(ids), np.uint16), minlength=1 << 16)
            yield C.batch_of(schema, batch.column("doc_id"), [len(x) // 2 for x in ids], ids, pa.nulls(len(ids), pa.binary()), pa.nulls(len(ids), pa.binary()))
        seen = np.flatnonzero(total)
        if len(seen):
            yield C.batch_of(schema, [None], [0], [None], [seen.astype("<u2").tobytes()], [total[seen].astype("<i8").tobytes()])

    return C.id_text(docs).mapInArrow(run, "doc_id long, n long, ids binary, seen binary, times binary")


def frequencies(ids: DataFrame) -> np.ndarray:
    """How often each of the 2**16 possible ids occurs, over all documents: the
    sum of what the tasks counted while they made the ids."""
    schema = pa.schema([("id", pa.int32()), ("n", pa.int64())])

    def run(batches):
        total = np.zeros(1 << 16, np.int64)
        for batch in batches:
            for seen, times in zip(batch.column("seen").to_pylist(), batch.column("times").to_pylist()):
                total[np.frombuffer(seen, "<u2")] += np.frombuffer(times, "<i8")
        seen = np.flatnonzero(total)
        yield C.batch_of(schema, seen.astype(np.int32), total[seen])

    out = np.zeros(1 << 16, np.int64)
    for r in ids.where("seen is not null").select("seen", "times").mapInArrow(run, "id int, n long").groupBy("id").agg(F.sum("n").alias("n")).collect():
        out[r.id] = r.n  # at most 2**16 rows
    return out


def ranking(counts: np.ndarray) -> np.ndarray:
    """The id of each rank: by frequency, then by id."""
    return np.lexsort((np.arange(len(counts)), -counts)).astype(np.uint32)


def _cuts(ids: DataFrame, shards: int) -> np.ndarray:
    """The last doc_id of each shard but the last; an id that fills several shards
    is there as often."""
    if shards < 2:
        return np.zeros(0, np.int64)
    at = F.percentile_approx(F.coalesce("doc_id", F.lit(int(NO_ID))), [i / shards for i in range(1, shards)], 10 * shards)
    return np.array(ids.agg(at).first()[0] or [], np.int64)  # below MAX_SHARDS


def write(docs: DataFrame, tokenizer: str, path: str, end_id: int = END_ID) -> None:
    """Write a store to a folder that all executors share."""
    spark = docs.sparkSession
    ids = C.materialize(tokenize(docs, tokenizer, end_id), "store-ids")
    counts = frequencies(ids)
    by_rank = ranking(counts)
    rank = np.empty(1 << 16, np.uint32)
    rank[by_rank] = np.arange(1 << 16, dtype=np.uint32)
    used = by_rank[: int((counts > 0).sum())]
    spark.createDataFrame(list(zip(range(len(used)), used.tolist(), counts[used].tolist())), "rank int, id int, n long").coalesce(1).write.parquet(f"{path}/ranks")
    total = int(counts.sum())
    shards = int(min(MAX_SHARDS, max(1, -(-total // SHARD_IDS))))
    rows = ids.where("ids is not null").select("doc_id", "n", "ids")
    bounds = _cuts(rows, shards)
    sent = spark.sparkContext.broadcast((rank, bounds))
    schema = pa.schema([("shard", pa.int32()), ("doc_id", pa.int64()), ("n", pa.int64()), ("control", pa.binary()), ("data", pa.binary())])

    def pack(batches):
        rank, bounds = sent.value
        done = 0  # rows before, so that an id of several shards is dealt over them alike on every run
        for batch in C.chunks(batches, 4 << 20, "ids"):
            doc_id = batch.column("doc_id").fill_null(int(NO_ID))
            sizes = batch.column("n").to_numpy()
            values = rank[np.frombuffer(b"".join(batch.column("ids").to_pylist()), np.uint16)]
            control, data, c, d = encode(values, sizes)
            control, data = control.tobytes(), data.tobytes()
            cut = lambda raw, n: [raw[b - x : b] for b, x in zip(np.cumsum(n).tolist(), n.tolist())]
            first, after = (np.searchsorted(bounds, doc_id.to_numpy(), side=s) for s in ("left", "right"))
            shard = first + (done + np.arange(len(first))) % np.maximum(after - first, 1)
            done += len(first)
            yield C.batch_of(schema, shard.astype(np.int32), doc_id, sizes, cut(control, c), cut(data, d))

    packed = rows.mapInArrow(pack, "shard int, doc_id long, n long, control binary, data binary")
    packed = packed.repartition(shards, "shard").sortWithinPartitions("shard", "doc_id", "n", "data")
    blocks = packed.mapInArrow(_blocks, "shard int, block int, before long, docs long, ids long, blob binary")
    blocks.write.option("compression", "none").parquet(f"{path}/blocks")


def _blocks(batches):
    schema = pa.schema([("shard", pa.int32()), ("block", pa.int32()), ("before", pa.int64()), ("docs", pa.int64()), ("ids", pa.int64()), ("blob", pa.binary())])
    held: list[tuple] = []
    shard, number, before, size = None, 0, 0, 0

    def close():
        doc_ids, sizes, control, data = zip(*held)
        return C.batch_of(schema, [shard], [number], [before], [len(held)], [size], [block(list(doc_ids), list(sizes), b"".join(control), b"".join(data))])

    for batch in batches:
        for s, *row in zip(*(batch.column(c).to_pylist() for c in ("shard", "doc_id", "n", "control", "data"))):
            if held and (s != shard or size >= BLOCK_IDS):
                yield close()
                number, before = (number + 1, before + size) if s == shard else (0, 0)
                held, size = [], 0
            shard = s
            held.append(row)
            size += row[1]
    if held:
        yield close()


def read(spark, path: str, with_ids: bool = False) -> DataFrame:
    """Documents of a store: doc_id, start (ids of all documents before), n_tokens,
    ids_crc32 and, with ``with_ids``, the ids (little-endian unsigned 32-bit)."""
    blocks = spark.read.parquet(f"{path}/blocks")
    by_rank = np.array([r.id for r in spark.read.parquet(f"{path}/ranks").orderBy("rank").collect()], np.uint32)  # at most 2**16
    sizes = {r.shard: r.n for r in blocks.groupBy("shard").agg(F.sum("ids").alias("n")).collect()}  # at most MAX_SHARDS
    base, at = {}, 0
    for shard in sorted(sizes):
        base[shard], at = at, at + sizes[shard]
    sent = spark.sparkContext.broadcast((base, by_rank))
    schema = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())] + [("ids", pa.binary())] * with_ids)

    def run(batches):
        base, by_rank = sent.value
        for batch in batches:
            for shard, before, raw in zip(*(batch.column(c).to_pylist() for c in ("shard", "before", "blob"))):
                doc_ids, sizes, control, data = unblock(raw)
                ids = by_rank[decode(control, data, sizes)].astype("<u4").tobytes()
                end = np.cumsum(sizes)
                cut = [ids[4 * (b - n) : 4 * b] for b, n in zip(end.tolist(), sizes.tolist())]
                known = pa.array(doc_ids, mask=doc_ids == NO_ID)
                yield C.batch_of(schema, known, base[shard] + before + end - sizes, sizes, [zlib.crc32(x) for x in cut], *([cut] if with_ids else []))

    return blocks.select("shard", "before", "blob").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids binary" * with_ids)


def op7_token_store(spark, sf_dir) -> DataFrame:
    path = C.table_path(spark, "store")
    write(C.table(spark, sf_dir, "documents"), tokens.tokenizer_path("word_bpe_49k.json"), path)
    return read(spark, path)
