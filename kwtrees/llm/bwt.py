"""Repeated passages by merging shard Burrows-Wheeler transforms.

Every window of ``LENGTH`` bytes is assigned to its minimizer, the 32-byte seed in
it with the least hash; windows that follow one another with one minimizer form a
run. Equal windows have equal minimizers, so a seed that occurs once needs no
text at all. Where a seed occurs in one context only, the runs are equal and all
repeated. Where its contexts differ, one text of each distinct run is gathered and
shards of such texts get their transform: the symbol before each suffix, in suffix
order. Shards are merged from their transforms alone. The steps from a suffix to
the next one follow from counting the symbols; the interleave of two shards is
refined over 4, 8, 16 ... symbols by looking that many steps ahead, each time by
merging two sorted key sequences, never by sorting suffixes again. Suffixes that a
refinement leaves in one block have so long a common prefix; blocks at full length
with two or more occurrences are the repeated intervals.

A seed with very many contexts is not merged: its distinct runs are cut into their
windows, which are counted by 128-bit hashes, combined before they are shuffled.

Answers go back to the runs by a join on run content, which Spark can split where
one content is in a third of all documents; counting combines before it shuffles.
Runs are found once and kept, packed by document.

Defined cases: null text is empty; a text shorter than the length has no window;
repeated rows and rows with one doc_id are documents of their own and repeat each
other; an empty table gives an empty result. Removal is judged on the input.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

LENGTH = 200
SEED = 32
#: Bytes of run texts that one merge takes up, and of a shard.
MERGE_BYTES, SHARD_BYTES = 256 << 10, 192 << 10
#: Contexts from which a seed's windows are counted by their hashes.
MANY_CONTEXTS = 4096
#: Bytes of text that are cut into runs at once: arrays of a few MB stay near the processor.
RUN_BYTES = 256 << 10
#: Symbols of a suffix that its first key holds, nine bits each.
HEAD = 7
_U = np.uint64
_POWERS = C.Powers()


# ------------------------------------------------------------------------ runs
def runs(texts: list[bytes], length: int = LENGTH, seed: int = SEED):
    """Runs of the texts' windows: (text, first window, bytes, seed hash, content
    hash), the bytes covering all windows of the run."""
    sizes = np.fromiter(map(len, texts), np.int64, len(texts))
    begin = np.concatenate(([0], np.cumsum(sizes)[:-1]))
    data = np.frombuffer(b"".join(texts), np.uint8)
    windows = np.maximum(sizes - length + 1, 0)
    n = len(data)
    if not windows.any():
        return [np.zeros(0, np.int64)] * 5
    up, down = _POWERS.reach(n + 1)
    sums = np.zeros(n + 1, _U)
    np.cumsum((data.astype(_U) + _U(1)) * up[:n], out=sums[1:])
    span = length - seed + 1
    here = n - seed + 1
    h = C.mix((sums[seed:] - sums[:here]) * down[:here])
    # high half: hash; low half: place, so that the first of equal seeds is taken
    packed = (h & _U(0xFFFFFFFF00000000)) | np.arange(here, dtype=_U)
    blocks = -(-here // span)
    grid = np.full(blocks * span, np.iinfo(_U).max, _U)
    grid[:here] = packed
    ahead = np.minimum.accumulate(grid.reshape(blocks, span), axis=1).ravel()
    back = np.minimum.accumulate(grid.reshape(blocks, span)[:, ::-1], axis=1)[:, ::-1].ravel()
    count = n - length + 1
    best = np.minimum(back[:count], ahead[span - 1 : span - 1 + count]) & _U(0xFFFFFFFF)
    doc = np.repeat(np.arange(len(texts)), windows)
    start = begin[doc] + np.arange(len(doc)) - np.repeat(np.cumsum(windows) - windows, windows)
    m = best[start].astype(np.int64)
    first = np.flatnonzero(np.concatenate(([True], (m[1:] != m[:-1]) | (doc[1:] != doc[:-1]))))
    last = np.append(first[1:], len(m)) - 1
    a, b = start[first], start[last] + length
    content = C.mix((sums[b] - sums[a]) * down[a] + ((b - a).astype(_U) << _U(40)) + _U(7))
    return doc[first], a - begin[doc[first]], b - a, h[m[first]], content


# ----------------------------------------------------------------- BWT and merge
class Shard:
    """The transform of some texts: ``bwt``, the symbol before each suffix in suffix
    order (bytes count from 1; 0 before a text's first byte). A text's end is a
    symbol of its own, below all bytes, so the first ``texts`` suffixes are the
    ends, in the order of the texts. ``at`` says where each suffix begins; merging
    carries it along and never looks at it."""

    __slots__ = ("bwt", "texts", "at")

    def __init__(self, bwt: np.ndarray, texts: int, at: np.ndarray):
        self.bwt, self.texts, self.at = bwt, texts, at


def _starts(keys: np.ndarray) -> np.ndarray:
    """For each of some sorted keys, where its run of equal keys begins."""
    new = np.ones(len(keys), bool)
    new[1:] = keys[1:] != keys[:-1]
    return np.maximum.accumulate(np.where(new, np.arange(len(keys)), 0))


def _shared_places(first: np.ndarray) -> np.ndarray:
    """Which places are in a run of two or more, given where each one's run begins."""
    alone = first == np.arange(len(first))
    alone[:-1] &= alone[1:]
    return np.flatnonzero(~alone)


def shard(texts: list[bytes]) -> Shard:
    """The transform of one shard, its suffixes sorted by doubling."""
    size = np.fromiter(map(len, texts), np.int64, len(texts)) + 1
    end = np.cumsum(size) - 1
    symbol = np.frombuffer(b"\0".join(texts) + b"\0", np.uint8).astype(np.int64) + 1
    last = np.repeat(end, size)
    place = np.arange(len(symbol))
    symbol[end], top = 0, 9 * (HEAD - 1)
    key = symbol << top
    for _ in range(HEAD - 1):  # a symbol, then the first ones of the next suffix
        key[:-1] = symbol[:-1] << top | key[1:] >> 9
        key[end] = 0
    key[end] = np.arange(len(texts))
    order = np.argsort(key)
    first = _starts(key[order])
    rank = np.empty(len(order), np.int64)
    rank[order] = first
    open_, known = _shared_places(first), HEAD
    while len(open_):  # only suffixes that are not told apart yet are looked at again
        at = order[open_]
        key = rank[at] << 32 | rank[np.minimum(at + known, last[at])]
        by = np.argsort(key)
        at, first = at[by], _starts(key[by])
        order[open_] = at
        rank[at] = open_[first]
        open_, known = open_[_shared_places(first)], 2 * known
    before = np.concatenate(([0], symbol[:-1]))  # an end's symbol stands before a text's first byte
    return Shard(before[order].astype(np.uint16), len(texts), order)


def following(one: Shard) -> np.ndarray:
    """For each suffix, the rank of the one that begins a symbol later, from the
    transform alone: the suffixes that begin with a symbol are, in order, those
    with this symbol before them, moved on. An end is followed by itself."""
    by_symbol = np.argsort(one.bwt, kind="stable")
    return np.concatenate((np.arange(one.texts), by_symbol[one.texts :])).astype(np.int32)


def _first_key(one: Shard, step: np.ndarray, texts: int, before: int) -> np.ndarray:
    """A key of the first four symbols of each suffix. Ends come first, one by one,
    of ``texts`` in all and with ``before`` of them in shards ahead."""
    begins = np.sort(one.bwt).astype(np.int64)  # the suffixes' own first symbols
    twice = begins << 9 | begins[step]
    key = (twice << 18 | twice[step[step]]) + texts
    key[: one.texts] = before + np.arange(one.texts)
    return key


class _Interleave:
    """The interleave of two shards as far as it is refined: for each merged place
    whether it is the second's, and for each suffix of either shard its block, named
    by the block's first merged place. Only places in blocks of two or more are
    looked at again."""

    def __init__(self, sizes: list[int]):
        self.blocks = [np.zeros(n, np.int64) for n in sizes]
        self.from_two = np.zeros(sum(sizes), bool)
        self.from_two[sizes[0] :] = True
        self.open = np.arange(sum(sizes))
        self.ranks = [np.arange(n) for n in sizes]  # the suffixes of either shard at open places

    def refine(self, keys: list[np.ndarray], keep: bool = True) -> np.ndarray | None:
        """Merge the sorted keys of the open suffixes, the first shard's of equal
        keys ahead. Without ``keep`` only the blocks that this gives are returned,
        for all merged places."""
        one, two = keys
        from_two = np.zeros(len(one) + len(two), bool)
        from_two[np.searchsorted(one, two, side="right") + np.arange(len(two))] = True
        merged = np.empty(len(from_two), np.int64)
        merged[from_two], merged[~from_two] = two, one
        first = _starts(merged)
        if not keep:
            out = np.arange(len(self.from_two))
            out[self.open] = self.open[first]
            self.from_two[self.open] = from_two
            return out
        self.from_two[self.open] = from_two
        block = self.open[first]
        shared = _shared_places(first)
        still = np.zeros(len(first), bool)
        still[shared] = True
        for i, own in enumerate((~from_two, from_two)):
            self.blocks[i][self.ranks[i]] = block[own]
            self.ranks[i] = self.ranks[i][still[own]]
        self.open = self.open[shared]
        return None

    def ahead(self, jump: list[np.ndarray]) -> list[np.ndarray]:
        """Keys of the open suffixes: their block, and that of the suffix further on."""
        return [b[r] << 32 | b[j[r]] for b, r, j in zip(self.blocks, self.ranks, jump)]


def merge(one: Shard, two: Shard, length: int = LENGTH, more: bool = True) -> tuple[Shard, np.ndarray]:
    """The merged shard (texts of one, then of two) and, per merged suffix, the
    block of its ``length``-byte prefix: suffixes of one block are equal so far.
    The order beyond that is refined only if there is ``more`` to merge. ``length``
    is at least 5."""
    steps = [following(one), following(two)]
    texts = one.texts + two.texts
    powers = {1: steps}  # by how many symbols later: the ranks of the suffixes there
    state = _Interleave([len(one.bwt), len(two.bwt)])
    state.refine([_first_key(x, step, texts, before) for x, step, before in zip((one, two), steps, (0, one.texts))])
    known, answer = 4, None
    while answer is None or (more and len(state.open)):
        if answer is None and 2 * known >= length:  # the length itself, aside
            answer = state.refine(state.ahead(_power(powers, length - known)), keep=False)
            if not more:
                break
        state.refine(state.ahead(_power(powers, known)))
        known *= 2
    from_two = state.from_two
    bwt, at = np.empty(len(from_two), np.uint16), np.empty(len(from_two), np.int64)
    bwt[~from_two], bwt[from_two] = one.bwt, two.bwt
    at[~from_two], at[from_two] = one.at, two.at + len(one.at)
    return Shard(bwt, texts, at), answer


def _power(powers: dict[int, list[np.ndarray]], n: int) -> list[np.ndarray]:
    """The rank of the suffix n symbols later, by composing powers of two."""
    out = None
    for bit in range(n.bit_length()):
        if 1 << bit not in powers:
            powers[1 << bit] = [x[x] for x in powers[1 << (bit - 1)]]
        if n >> bit & 1:
            own = powers[1 << bit]
            out = own if out is None else [y[x] for x, y in zip(out, own)]
    return out


def repeated(texts: list[bytes], weights: np.ndarray, length: int = LENGTH, shard_bytes: int = SHARD_BYTES) -> list[np.ndarray]:
    """For each text, which of its windows occur twice or more in all texts, where
    a text stands for ``weights`` equal ones."""
    size = np.fromiter(map(len, texts), np.int64, len(texts))
    total = int(size.sum())
    count = min(len(texts), max(2, -(-total // shard_bytes)))
    piece = np.minimum((np.cumsum(size) - size) // max(1, -(-total // count)), count - 1)
    parts = [shard(own) for i in range(count) if (own := [t for t, p in zip(texts, piece.tolist()) if p == i])]
    if len(parts) == 1:
        parts.append(Shard(np.zeros(0, np.uint16), 0, np.zeros(0, np.int64)))
    blocks = None
    while len(parts) > 1:
        merged = [merge(x, y, length, len(parts) > 2) for x, y in zip(parts[::2], parts[1::2])]
        blocks = merged[0][1]
        parts = [m[0] for m in merged] + parts[len(parts) - len(parts) % 2 :]
    at = parts[0].at
    begin = np.cumsum(size + 1) - size - 1
    owner = np.repeat(np.arange(len(texts)), size + 1)
    inside = np.arange(len(owner)) - begin[owner] + length <= size[owner]
    valid = inside[at]
    of, windows = blocks[valid], at[valid]
    seen = np.bincount(of, weights=weights[owner[windows]], minlength=len(blocks))
    twice = np.zeros(len(owner), bool)
    twice[windows] = seen[of] >= 2
    return [twice[b : b + max(0, n - length + 1)] for b, n in zip(begin.tolist(), size.tolist())]


# ------------------------------------------------------------------------- Spark
def _keyed(docs: DataFrame) -> DataFrame:
    rows = C.id_text(docs)
    return rows.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("key"))


_PACKED = "key long, seeds binary, contents binary, ats binary, sizes binary"


def _run_rows(rows: DataFrame) -> DataFrame:
    """The runs of each document that has any, packed into one row."""
    schema = pa.schema([("key", pa.int64()), *((c, pa.binary()) for c in ("seeds", "contents", "ats", "sizes"))])

    def run(batches):
        for batch in C.chunks(batches, RUN_BYTES):
            doc, at, size, seed, content = runs(C.utf8(batch.column("text")))
            if len(doc):
                first = np.flatnonzero(np.concatenate(([True], doc[1:] != doc[:-1])))
                stop = np.append(first[1:], len(doc))
                cut = lambda x, w: (lambda raw: [raw[w * a : w * b] for a, b in zip(first.tolist(), stop.tolist())])(x.tobytes())  # noqa: E731, B023
                yield C.batch_of(schema, batch.column("key").to_numpy()[doc[first]], cut(seed, 8), cut(content, 8), cut(at.astype("<i4"), 4), cut(size.astype("<i4"), 4))

    return rows.select("key", "text").mapInArrow(run, _PACKED)


def _unpacked(batch: pa.RecordBatch):
    """seed, content, key, at, size of a batch of packed rows."""
    col = {c: batch.column(c).to_pylist() for c in ("seeds", "contents", "ats", "sizes")}
    key = np.repeat(batch.column("key").to_numpy(), [len(x) // 8 for x in col["seeds"]])
    seed, content = (np.frombuffer(b"".join(col[c]), "<i8") for c in ("seeds", "contents"))
    at, size = (np.frombuffer(b"".join(col[c]), "<i4") for c in ("ats", "sizes"))
    return seed, content, key, at, size


def _each_run(packed: DataFrame) -> DataFrame:
    schema = pa.schema([("seed", pa.int64()), ("content", pa.int64()), ("key", pa.int64()), ("at", pa.int32()), ("size", pa.int32())])

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                yield C.batch_of(schema, *_unpacked(batch))

    return packed.mapInArrow(run, "seed long, content long, key long, at int, size int")


def _distinct_runs(packed: DataFrame) -> DataFrame:
    """The distinct runs of each batch of documents, with how often they occur
    there and one place: what many documents share is one row a batch."""
    schema = pa.schema([("seed", pa.int64()), ("content", pa.int64()), ("n", pa.int64()), ("key", pa.int64()), ("at", pa.int32()), ("size", pa.int32())])

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            seed, content, key, at, size = _unpacked(batch)
            order = np.lexsort((content, seed))
            s, c = seed[order], content[order]
            first = np.flatnonzero(np.concatenate(([True], (s[1:] != s[:-1]) | (c[1:] != c[:-1]))))
            n, take = np.diff(np.append(first, len(s))), order[first]
            yield C.batch_of(schema, seed[take], content[take], n, key[take], at[take], size[take])

    return packed.mapInArrow(run, "seed long, content long, n long, key long, at int, size int")


_MET = pa.schema([("seed", pa.int64()), ("content", pa.int64()), ("n", pa.int64()), ("contexts", pa.int64()), ("key", pa.int64()), ("at", pa.int32()), ("size", pa.int32())])


def _met_again(batches):
    """Rows ordered by seed: those whose seed occurs again, with the number of its
    contexts. Keeps only the last, unfinished seed between batches."""
    rest = None
    for batch in batches:
        rows = pa.Table.from_batches([batch] if rest is None else [*rest.to_batches(), batch]).combine_chunks()
        seed = rows.column("seed").to_numpy()
        at = int(np.searchsorted(seed, seed[-1])) if (seed[:-1] <= seed[1:]).all() else int(np.flatnonzero(seed != seed[-1])[-1]) + 1 if (seed != seed[-1]).any() else 0
        rest = rows.slice(at)
        yield from _again(rows.slice(0, at))
    if rest is not None:
        yield from _again(rest)


def _again(rows: pa.Table):
    if not rows.num_rows:
        return
    seed, n = rows.column("seed").to_numpy(), rows.column("n").to_numpy()
    first = np.flatnonzero(np.concatenate(([True], seed[1:] != seed[:-1])))
    contexts = np.diff(np.append(first, len(seed)))
    total = np.add.reduceat(n, first)
    keep = np.repeat(total > 1, contexts)
    if keep.any():
        rows = rows.append_column("contexts", pa.array(np.repeat(contexts, contexts))).filter(pa.array(keep))
        yield from rows.select(_MET.names).cast(_MET).to_batches()


_ANSWER = pa.schema([("seed", pa.int64()), ("content", pa.int64()), ("spans", pa.binary())])


def _spans(flags: np.ndarray, length: int) -> np.ndarray:
    """Byte ranges (start, end), as 32-bit pairs, that flagged windows cover."""
    edge = np.flatnonzero(np.diff(np.concatenate(([False], flags, [False])).astype(np.int8)))
    pairs = np.stack([edge[0::2], edge[1::2] - 1 + length], 1)
    return pairs.astype("<i4")


def _solve(batches):
    """Run texts ordered by seed, merged in portions that never cut a seed."""
    held: list[tuple] = []
    size = 0

    def close():
        flags = repeated([t for _, _, _, t in held], np.array([n for _, _, n, _ in held], np.float64))
        out = [(s, c, _spans(f, LENGTH).tobytes()) for (s, c, _, _), f in zip(held, flags) if f.any()]
        if out:
            yield C.batch_of(_ANSWER, *map(list, zip(*out)))

    for batch in batches:
        for row in zip(*(batch.column(c).to_pylist() for c in ("seed", "content", "n", "part"))):
            if held and size >= MERGE_BYTES and row[0] != held[-1][0]:
                yield from close()
                held, size = [], 0
            held.append(row)
            size += len(row[3])
    if held:
        yield from close()


def _windows(batches):
    """The windows of run texts by two hashes: h1, h2, seed, content, n, place."""
    schema = pa.schema([("h1", pa.int64()), ("h2", pa.int64()), ("seed", pa.int64()), ("content", pa.int64()), ("n", pa.int64()), ("place", pa.int32())])
    for batch in C.chunks(batches, RUN_BYTES, "part"):
        parts = batch.column("part").to_pylist()
        size = np.fromiter(map(len, parts), np.int64, len(parts))
        data = np.frombuffer(b"".join(parts), np.uint8)
        many = np.maximum(size - LENGTH + 1, 0)
        row = np.repeat(np.arange(len(parts)), many)
        place = np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many)
        start = (np.cumsum(size) - size)[row] + place
        one = C.range_hashes(data, start, start + LENGTH)
        two = C.range_hashes(data ^ np.uint8(0xA5), start, start + LENGTH)
        seed, content, n = (batch.column(c).to_numpy()[row] for c in ("seed", "content", "n"))
        yield C.batch_of(schema, one.view(np.int64), two.view(np.int64), seed, content, n, place.astype(np.int32))


def _flags(batches):
    """Of runs whose repeated windows are listed: the byte ranges these cover."""
    for batch in batches:
        spans = []
        for places in batch.column("places").to_pylist():
            flags = np.zeros(max(places) + 1, bool)
            flags[places] = True
            spans.append(_spans(flags, LENGTH).tobytes())
        yield C.batch_of(_ANSWER, batch.column("seed"), batch.column("content"), spans)


def _of_many(parts: DataFrame) -> DataFrame:
    """Answers for seeds with very many contexts, from counts of their windows."""
    found = C.materialize(parts.mapInArrow(_windows, "h1 long, h2 long, seed long, content long, n long, place int"), "repeat-windows")
    twice = found.groupBy("h1", "h2").agg(F.sum("n").alias("n")).where("n > 1").select(F.col("h1").alias("g1"), F.col("h2").alias("g2"))
    again = found.join(twice.hint("merge"), (F.col("h1") == F.col("g1")) & (F.col("h2") == F.col("g2")))
    # a run has fewer windows than the window has bytes
    return again.groupBy("seed", "content").agg(F.collect_list("place").alias("places")).mapInArrow(_flags, "seed long, content long, spans binary")


def repeats(docs: DataFrame) -> DataFrame:
    """doc_id, text and ``spans``: packed byte ranges to remove, per row."""
    rows = _keyed(docs)
    packed = C.materialize(_run_rows(rows), "repeat-runs")
    counted = _distinct_runs(packed).repartition("seed").groupBy("seed", "content").agg(F.sum("n").alias("n"), F.min(F.struct("key", "at", "size")).alias("r"))
    counted = counted.select("seed", "content", "n", "r.*").sortWithinPartitions("seed", "content")
    met = C.materialize(counted.mapInArrow(_met_again, "seed long, content long, n long, contexts long, key long, at int, size int"), "repeat-seeds")
    same = met.where("contexts = 1").select("seed", "content", F.lit(None).cast("binary").alias("spans"))
    asked = met.where("contexts > 1").select("seed", "content", "n", (F.col("contexts") >= MANY_CONTEXTS).alias("many"), "key", F.col("at").alias("p"), F.col("size").alias("l"))
    body = rows.select(F.col("key").alias("k"), F.col("text").cast("binary").alias("body")).hint("merge")
    parts = body.join(asked, F.col("k") == F.col("key")).select("seed", "content", "n", "many", F.substring("body", F.col("p") + 1, F.col("l")).alias("part"))
    parts = C.materialize(parts.dropDuplicates(["seed", "content"]), "repeat-parts")
    few = parts.where("not many").drop("many").repartition("seed").sortWithinPartitions("seed", "content")
    answers = same.unionByName(few.mapInArrow(_solve, "seed long, content long, spans binary")).unionByName(_of_many(parts.where("many").drop("many")))
    answers = C.materialize(answers, "repeat-answers").withColumnsRenamed({"seed": "s", "content": "c"}).hint("merge")
    where = _each_run(packed).join(answers, (F.col("seed") == F.col("s")) & (F.col("content") == F.col("c")))
    # rows with one key are equal: their runs are listed once
    per_doc = where.groupBy("key").agg(F.collect_set(F.struct("at", "size", "spans")).alias("found"))
    per_doc = C.materialize(per_doc, "repeat-spans").withColumnRenamed("key", "k").hint("merge")
    return rows.join(per_doc, F.col("key") == F.col("k"), "left").select("doc_id", "text", "found")


def removed(found: list[dict] | None) -> list[tuple[int, int]]:
    """Maximal byte ranges that the found windows cover."""
    cover = []
    for f in found or ():
        if f["spans"] is None:
            cover.append((f["at"], f["at"] + f["size"]))
        else:
            cover += [(f["at"] + a, f["at"] + b) for a, b in np.frombuffer(f["spans"], "<i4").reshape(-1, 2).tolist()]
    out: list[tuple[int, int]] = []
    for a, b in sorted(cover):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def kept(raw: bytes, spans: list[tuple[int, int]]) -> bytes:
    """The bytes outside the spans."""
    out, at = [], 0
    for a, b in spans:
        out.append(raw[at:a])
        at = b
    return b"".join([*out, raw[at:]])


def deduplicated(docs: DataFrame) -> DataFrame:
    """doc_id and the kept bytes of every row."""

    def run(batches):
        schema = pa.schema([("doc_id", pa.int64()), ("kept", pa.binary())])
        for batch in C.chunks(batches):
            yield C.batch_of(schema, batch.column("doc_id"), [kept(t, removed(f)) for t, f in zip(C.utf8(batch.column("text")), batch.column("found").to_pylist())])

    return repeats(docs).mapInArrow(run, "doc_id long, kept binary")


def op3_bwt(spark, sf_dir) -> DataFrame:
    schema = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())])

    def run(batches):
        for batch in C.chunks(batches):
            out = []
            for i, t, f in zip(batch.column("doc_id").to_pylist(), C.utf8(batch.column("text")), batch.column("found").to_pylist()):
                spans = removed(f)
                out.append((i, len(t), sum(b - a for a, b in spans), len(spans), hashlib.sha256(kept(t, spans)).hexdigest()))
            yield C.batch_of(schema, *map(list, zip(*out)))

    return repeats(C.table(spark, sf_dir, "documents")).mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
