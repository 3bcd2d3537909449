"""Mixture-controlled packing by deficit round-robin over source queues.

The corpus is one stream of windows. In every window each source queue may send
its quantum, the window's size times the queue's target share; what a quantum
leaves over as a fraction is its deficit and is carried to the next window. A
queue that runs dry leaves its share to the others. Documents are cut where a
quantum or a sequence ends, so every sequence but the last is full.

Nothing is simulated token by token: between two moments at which a queue runs
dry, the tokens a queue has sent after k windows are floor(k * quantum), which
any executor computes for any document from the queue totals. Deficits are thus
carried across partitions without any of them waiting for another. Ids are made
once, written to the shared folder, and never shuffled.

Defined cases: null text is empty and has only its end id; a null source is a
queue of its own; repeated rows are packed as often as they occur; an empty
table has no piece. A source that ``targets`` names has a queue of its own, and so
have the largest others, as many as ``MAX_QUEUES`` allows. The rest are dealt by
hash over shared queues; a shared queue has the sum of its sources' shares and
sends their documents in the order of the partitions.
"""

from __future__ import annotations

import zlib
from collections.abc import Mapping

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common as C
from . import tokens

SEQUENCE = 1024
#: Tokens of a window: so many sequences share the target mixture exactly.
WINDOW = 64 * SEQUENCE
END_ID = 0
#: Queues besides those of named sources, and how many of them are shared.
MAX_QUEUES, SHARED = 256, 16
#: Target shares are kept as fractions of this, so that products fit 64 bits.
GRAIN = 1 << 17
#: Rows of the table of queue totals (about 40 bytes each) that may be broadcast.
BROADCAST_ROWS = 500_000
_IDS = "pid int, source string, before long, doc_id long, n long, ids binary"


def tokenize(docs: DataFrame, tokenizer: str, end_id: int) -> DataFrame:
    """Ids of each text with the end id, and the tokens of its source before it
    in its partition."""
    C.bound_batches(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"),
                       F.coalesce(F.col("source").cast("string"), F.lit("\0")).alias("source"))
    schema = pa.schema([("pid", pa.int32()), ("source", pa.string()), ("before", pa.int64()), ("doc_id", pa.int64()), ("n", pa.int64()), ("ids", pa.binary())])
    last = np.array([end_id], np.uint16).tobytes()

    def run(batches):
        pid, sent, encode = TaskContext.get().partitionId(), {}, tokens.encoder(tokenizer, "part").encode
        for batch in C.chunks(batches, remember=True):
            ids = [x + last for x in encode(C.utf8(batch.column("text")))]
            source, before = batch.column("source").to_pylist(), []
            for s, x in zip(source, ids):
                before.append(sent.get(s, 0))
                sent[s] = before[-1] + len(x) // 2
            yield C.batch_of(schema, np.full(len(ids), pid, np.int32), batch.column("source"), before, batch.column("doc_id"), [len(x) // 2 for x in ids], ids)

    return rows.mapInArrow(run, _IDS)


class Schedule:
    """Which tokens of which queue each window takes, in phases of equal quanta."""

    def __init__(self, totals: list[int], shares: list[float], window: int = WINDOW):
        self.window = window
        left = np.array(totals, np.int64)
        whole = sum(shares)
        weight = np.array([max(1, round(GRAIN * x / whole)) if x > 0 else 0 for x in shares], np.int64)
        begin, at, weights, rooms, windows = [np.zeros_like(left)], [0], [], [], []
        while left.any():
            w = np.where(left > 0, weight, 0)
            if not w.any():  # only queues without a share are left
                w = (left > 0).astype(np.int64)
            total = int(w.sum())
            fit = [int(((int(r) + 1) * total - 1) // (window * int(x))) for r, x in zip(left, w) if x]
            k = max(1, min(fit))
            sent = np.minimum(left, k * window * w // total)
            if not sent.any():  # quanta below one token each
                k = window
                sent = np.minimum(left, k * window * w // total)
            weights.append(w)
            rooms.append(left.copy())
            windows.append(k)
            left = left - sent
            begin.append(begin[-1] + sent)
            at.append(at[-1] + int(sent.sum()))
        self.begin, self.at, self.windows = np.array(begin), np.array(at, np.int64), windows
        self.weights, self.rooms = weights, rooms

    def served(self, phase: int, k: np.ndarray) -> np.ndarray:
        """Tokens each queue has sent in a phase after k of its windows."""
        w = self.weights[phase]
        k = np.minimum(k, self.windows[phase])
        return np.minimum(self.rooms[phase], k[:, None] * (self.window * w) // int(w.sum()))

    def place(self, queue: int, at: np.ndarray):
        """For positions in a queue: the position in the packed stream, and how
        many tokens on from there the queue's quantum ends."""
        to, room = np.empty_like(at), np.empty_like(at)
        phase = np.searchsorted(self.begin[:, queue], at, side="right") - 1
        for p in np.unique(phase):
            of = phase == p
            rel = at[of] - self.begin[p, queue]
            w = self.weights[p]
            k = ((rel + 1) * int(w.sum()) - 1) // (self.window * int(w[queue]))
            ks, back = np.unique(k, return_inverse=True)
            low, high = self.served(p, ks), self.served(p, ks + 1)
            start = self.at[p] + low.sum(1) + (high - low)[:, :queue].sum(1)
            to[of] = start[back] + rel - low[back, queue]
            room[of] = high[back, queue] - rel
        return to, room


def pieces(docs: DataFrame, tokenizer: str, targets: Mapping[str, float] | None = None, end_id: int = END_ID, sequence: int = SEQUENCE, window: int = WINDOW, with_ids: bool = False) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens,
    sequence_id, offset, and source (and ids with ``with_ids``).

    ``targets`` gives sources their shares of each window; a source it does not
    name has no share until the named ones have run dry. Without it the shares
    are those of the corpus, so that every window mirrors the whole.
    """
    spark = docs.sparkSession
    ids = C.materialize(tokenize(docs, tokenizer, end_id), "packing-ids")
    parts = C.materialize(ids.groupBy("pid", "source").agg(F.sum("n").alias("n")), "packing-totals")
    named = F.col("source").isin([s for s in targets or () if s is not None])
    totals = parts.groupBy("source").agg(F.sum("n").alias("n")).orderBy(F.when(named, 0).otherwise(1), F.desc("n"), "source").limit(MAX_QUEUES + len(targets or ())).collect()
    own = MAX_QUEUES + len(targets or ()) - SHARED
    known = {r.source: i for i, r in enumerate(totals if len(totals) <= own else totals[:own])}
    rest = F.lit(len(known)) + F.pmod(F.xxhash64("source"), F.lit(SHARED)).cast("int")
    queue = F.coalesce(F.create_map(*(F.lit(x) for pair in known.items() for x in pair))[F.col("source")], rest) if known else rest
    parts = parts.withColumn("queue", queue)
    sums = {r.queue: r.n for r in parts.groupBy("queue").agg(F.sum("n").alias("n")).collect()}  # at most MAX_QUEUES and the targets
    count = max(sums, default=0) + 1
    amount = [sums.get(i, 0) for i in range(count)]
    names = sorted(known, key=known.get)
    share = [float(targets.get(names[i], 0.0)) if i < len(names) else 0.0 for i in range(count)] if targets else [float(x) for x in amount]
    plan = spark.sparkContext.broadcast(Schedule(amount, share if any(share) else [1.0] * count, window))
    order = Window.partitionBy("queue").orderBy("pid", "source").rowsBetween(Window.unboundedPreceding, -1)
    base = parts.select("pid", "source", "queue", F.coalesce(F.sum("n").over(order), F.lit(0)).alias("base"))
    base = F.broadcast(base) if parts.count() <= BROADCAST_ROWS else base
    rows = ids.join(base, ["pid", "source"]).select("doc_id", "source", "queue", (F.col("base") + F.col("before")).alias("at"), "n", "ids")
    fields = [("doc_id", pa.int64()), ("source", pa.string()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64())]
    schema = pa.schema(fields + [("ids", pa.binary())] * with_ids)

    def run(batches):
        for batch in C.chunks(batches, 8 << 20, "ids"):
            yield from _cut(batch, plan.value, sequence, schema)

    return rows.mapInArrow(run, "doc_id long, source string, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long" + ", ids binary" * with_ids)


def _cut(batch: pa.RecordBatch, plan: Schedule, sequence: int, schema: pa.Schema):
    queue, begin, n = (batch.column(c).to_numpy() for c in ("queue", "at", "n"))
    row, at = np.arange(len(n)), begin.copy()
    found = []
    while len(row):
        to, room = np.empty_like(at), np.empty_like(at)
        for q in np.unique(queue[row]):
            of = queue[row] == q
            to[of], room[of] = plan.place(int(q), at[of])
        size = np.minimum(np.minimum(begin[row] + n[row] - at, room), sequence - to % sequence)
        found.append((row, at - begin[row], size, to))
        at = at + size
        on = at < begin[row] + n[row]
        row, at = row[on], at[on]
    row, start, size, to = (np.concatenate(x) for x in zip(*found))
    order = np.lexsort((start, row))
    row, start, size, to = row[order], start[order], size[order], to[order]
    wide = [np.frombuffer(x, np.uint16).astype("<u4").tobytes() for x in batch.column("ids").to_pylist()]
    cut = [wide[r][4 * a : 4 * b] for r, a, b in zip(row.tolist(), start.tolist(), (start + size).tolist())]
    take = pa.array(row)
    columns = [batch.column("doc_id").take(take), batch.column("source").take(take), start, size, [zlib.crc32(x) for x in cut], n[row], to // sequence, to % sequence]
    yield C.batch_of(schema, *columns, *([cut] if "ids" in schema.names else []))


def sequences(packed: DataFrame) -> DataFrame:
    """The sequences themselves from pieces made with ids: sequence_id, length
    and ids (little-endian unsigned 32-bit, unpadded). A sequence gathers at most
    its own 1024 tokens."""
    parts = F.array_sort(F.collect_list(F.struct("offset", "length", "ids")))
    got = packed.groupBy("sequence_id").agg(parts.alias("p"), F.sum("length").alias("length"))
    return got.select("sequence_id", "length", F.aggregate("p", F.lit("").cast("binary"), lambda a, x: F.concat(a, x["ids"])).alias("ids"))


def op5_packing(spark, sf_dir) -> DataFrame:
    got = pieces(C.table(spark, sf_dir, "documents"), tokens.tokenizer_path("byte_bpe_50k.json"))
    return got.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")
