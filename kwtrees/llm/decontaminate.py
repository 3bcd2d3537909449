"""Benchmark decontamination with suffix arrays over shards of the corpus.

Each shard (a few MB of documents) gets a word-level suffix array. Every suffix
of every test item is searched in it by binary search, which gives the range of
corpus suffixes that share its window, their longest common prefix with it and
so the longest verbatim matches and their places. Only positions that can begin
a window enter an array: a word no test item has ends every match, and the first
words must occur in the items in this order.

The test items are broadcast in blocks of a checked size; if they are larger,
the documents pass one block after the other within the same stage. No shuffle.

Defined cases: null or empty text has no words; an item without words has no
window; repeated rows are judged one by one; items with equal text are both
reported; null item ids are not reported; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

WINDOW = 13
SHARD_BYTES = 4 << 20
#: Bytes of item texts that are broadcast at once.
BLOCK_BYTES = 16 << 20
_HEAD = 4
_FOUND = "array<struct<item:string,item_word:int,word:int,words:int>>"
_FOUND_TYPE = pa.list_(pa.struct([("item", pa.string()), ("item_word", pa.int32()), ("word", pa.int32()), ("words", pa.int32())]))


class Items:
    """The words of a block of test items, numbered from 1, and their windows."""

    def __init__(self, ids: list[str], texts: list[bytes], window: int):
        self.ids = ids
        h, _, _, _, first = C.split_words(texts, "alnum")
        self.vocabulary, number = np.unique(h, return_inverse=True)
        size = np.diff(first)
        self.words = np.zeros(len(h) + len(size) + 1, np.int64)  # a 0 after each item
        item = np.repeat(np.arange(len(size)), size)
        place = np.arange(len(h)) + item
        self.words[place] = number + 1
        within = np.arange(len(h)) - first[item]
        need = np.minimum(window, size[item])
        starts = within + need <= size[item]
        self.at, self.item, self.within, self.need = place[starts], item[starts], within[starts], need[starts]
        self.left = (size[item] - within)[starts]
        self.least = int(self.need.min()) if len(self.at) else 0
        self.head = min(_HEAD, self.least)
        self.heads = np.unique(_heads(self.words, self.at, self.head)) if len(self.at) else np.zeros(0, np.uint64)


def _heads(words: np.ndarray, at: np.ndarray, n: int) -> np.ndarray:
    out = np.zeros(len(at), np.uint64)
    for i in range(n):
        out = C.mix(out + words[at + i].astype(np.uint64) * np.uint64(0x9FB21C651E98DF25))
    return out


def suffix_array(words: np.ndarray, at: np.ndarray, depth: int) -> np.ndarray:
    """The given positions in the order of the words that follow, compared to
    ``depth``: groups that are still equal are refined two words at a time."""
    order, group = at.copy(), np.zeros(len(at), np.int64)
    padded = np.concatenate((words, np.zeros(depth + 2, np.int64)))
    live = np.arange(len(at))
    for d in range(0, depth, 2):
        if not len(live):
            break
        key = padded[order[live] + d] << 32 | padded[order[live] + d + 1]
        by = np.lexsort((key, group[live]))
        order[live], key = order[live[by]], key[by]
        new = np.concatenate(([True], (key[1:] != key[:-1]) | (np.diff(group[live]) != 0)))
        group[live] = live[np.maximum.accumulate(np.where(new, np.arange(len(live)), 0))]
        same = np.flatnonzero(~new)
        keep = np.zeros(len(live), bool)
        keep[same] = keep[same - 1] = True
        live = live[keep]
    return order


def _compare(a: np.ndarray, p: np.ndarray, b: np.ndarray, q: np.ndarray, most: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Common words of a from p and b from q, up to ``most`` and never beyond a 0;
    and the sign of the first difference (0 where ``most`` was reached)."""
    same, sign = np.zeros(len(p), np.int64), np.zeros(len(p), np.int64)
    live = np.arange(len(p))
    while len(live):
        live = live[same[live] < most[live]]
        x, y = a[p[live] + same[live]], b[q[live] + same[live]]
        equal = (x == y) & (x != 0)
        sign[live] = np.where(equal, 0, np.where(x < y, -1, 1))
        live = live[equal]
        same[live] += 1
    return same, sign


def search(words: np.ndarray, order: np.ndarray, items: Items, pick: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For the picked test suffixes: the range of the suffix array whose entries
    begin with the suffix's window."""
    bounds = []
    for above in (False, True):
        low, high = np.zeros(len(pick), np.int64), np.full(len(pick), len(order))
        while len(open_ := np.flatnonzero(low < high)):
            mid = (low[open_] + high[open_]) // 2
            same, sign = _compare(words, order[mid], items.words, items.at[pick[open_]], items.need[pick[open_]])
            down = (sign < 0) | (above & (same == items.need[pick[open_]]))
            low[open_] = np.where(down, mid + 1, low[open_])
            high[open_] = np.where(down, high[open_], mid)
        bounds.append(low)
    return bounds[0], bounds[1]


def matches(texts: list[bytes], items: Items):
    """Maximal verbatim matches of a shard: (document, word, item, item word,
    words), and the number of words of each document."""
    h, doc, _, _, first = C.split_words(texts, "alnum")
    n = np.diff(first)
    none = [np.zeros(0, np.int64)] * 5
    if not len(h) or not len(items.at):
        return none, n
    near = np.minimum(np.searchsorted(items.vocabulary, h), len(items.vocabulary) - 1)
    number = np.where(items.vocabulary[near] == h, near + 1, 0)
    words = np.zeros(len(h) + len(texts) + 8, np.int64)  # a 0 after each document
    place = np.arange(len(h)) + doc
    words[place] = number
    stop = np.flatnonzero(words == 0)
    at = place[number > 0]
    at = at[stop[np.searchsorted(stop, at)] - at >= items.least]
    at = at[np.isin(_heads(words, at, items.head), items.heads)]
    if not len(at):
        return none, n
    words = np.concatenate((words, np.zeros(int(items.left.max()) + 1, np.int64)))
    order = suffix_array(words, at, int(items.left.max()))
    pick = np.flatnonzero(np.isin(_heads(items.words, items.at, items.head), np.unique(_heads(words, at, items.head))))
    low, high = search(words, order, items, pick)
    count = high - low
    test = np.repeat(pick, count)
    where = order[np.repeat(low - np.concatenate(([0], np.cumsum(count)[:-1])), count) + np.arange(int(count.sum()))]
    # a match that the words before belong to as well is part of a longer one
    inner = (where > 0) & (items.within[test] > 0) & (words[where - 1] == items.words[items.at[test] - 1]) & (words[where - 1] != 0)
    test, where = test[~inner], where[~inner]
    long, _ = _compare(words, where, items.words, items.at[test], items.left[test])
    begin = first[:-1] + np.arange(len(texts))
    of = np.searchsorted(begin, where, side="right") - 1
    return [of, where - begin[of], items.item[test], items.within[test], long], n


def item_blocks(benchmark: DataFrame, window: int, block_bytes: int = BLOCK_BYTES):
    """The test items in blocks whose size is checked before they are collected."""
    rows = benchmark.select(F.col("item_id").cast("string").alias("item_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).where("item_id is not null")
    size = rows.agg(F.sum(F.octet_length("text") + 64)).first()[0] or 0
    blocks = max(1, -(-size // block_bytes))
    for i in range(blocks):
        got = rows.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == i).orderBy("item_id", "text").collect()
        yield Items([r.item_id for r in got], [r.text.encode() for r in got], window), i == blocks - 1


def locate(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES, finish=None, finished: str | None = None) -> DataFrame:
    """All columns of docs with ``found`` (maximal verbatim matches: item, its
    word, the document's word, number of words) and ``n_words``. ``finish`` turns
    each batch of that into one of the schema ``finished``, in the same worker
    that has searched the last block of items."""
    C.bound_batches(docs.sparkSession)
    out = docs.withColumn("found", F.array().cast(_FOUND)).withColumn("n_words", F.lit(0).cast("long"))
    schema = out.schema
    for items, is_last in item_blocks(benchmark, window, block_bytes):  # one block on the driver at a time
        sent = docs.sparkSession.sparkContext.broadcast(items)
        del items
        last = finish if is_last else None

        def run(batches, sent=sent, last=last):
            items = sent.value
            for batch in C.chunks(batches, SHARD_BYTES):
                (doc, word, item, inner, long), n = matches(C.utf8(batch.column("text")), items)
                found = batch.column("found").to_pylist()
                for d, w, i, k, m in zip(*(x.tolist() for x in (doc, word, item, inner, long))):
                    found[d].append({"item": items.ids[i], "item_word": k, "word": w, "words": m})
                names = batch.schema.names
                columns = list(batch.columns)
                columns[names.index("found")] = pa.array(found, _FOUND_TYPE)
                columns[names.index("n_words")] = pa.array(n.astype(np.int64))
                out = pa.RecordBatch.from_arrays(columns, names=names)
                yield last(out) if last else out

        out = out.mapInArrow(run, finished if last else schema)
    return out


def _covered(found: list[dict]) -> int:
    total, end = 0, 0
    for a, b in sorted((m["word"], m["word"] + m["words"]) for m in found):
        total += max(0, b - max(a, end))
        end = max(end, b)
    return total


def judged(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Per row: doc_id, n_words, n_hit, n_items, items_sha256, contaminated."""
    schema = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_hit", pa.int64()), ("n_items", pa.int64()), ("items_sha256", pa.string()), ("contaminated", pa.bool_())])

    def digest(batch: pa.RecordBatch) -> pa.RecordBatch:
        found, n = batch.column("found").to_pylist(), batch.column("n_words").to_pylist()
        hit = [_covered(f) for f in found]
        items = [sorted({m["item"] for m in f}) for f in found]
        return C.batch_of(schema, batch.column("doc_id"), n, hit, [len(x) for x in items], [hashlib.sha256(",".join(x).encode()).hexdigest() for x in items], [h > 0 and 20 * h >= w for h, w in zip(hit, n)])

    return locate(C.id_text(docs), benchmark, finish=digest, finished="doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean")


def keep_clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows, all columns, that are not contaminated."""
    plain = [F.col(c).alias(f"c{i}") if c != "text" else F.col(c) for i, c in enumerate(docs.columns)]
    rows = docs.select(*plain)

    def clean(batch: pa.RecordBatch) -> pa.RecordBatch:
        hit = [_covered(f) for f in batch.column("found").to_pylist()]
        kept = batch.filter(pa.array([not (h > 0 and 20 * h >= w) for h, w in zip(hit, batch.column("n_words").to_pylist())], pa.bool_()))
        return kept.select([n for n in kept.schema.names if n not in ("found", "n_words")])

    kept = locate(rows, benchmark, finish=clean, finished=rows.schema)
    return kept.select(*(F.col("text" if c == "text" else f"c{i}").alias(c) for i, c in enumerate(docs.columns)))


def op1_decontaminate(spark, sf_dir) -> DataFrame:
    return judged(C.table(spark, sf_dir, "documents"), C.table(spark, sf_dir, "benchmark"))


_WORDS = "regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
SQL = f"""
WITH items AS (SELECT item_id::VARCHAR AS item, {_WORDS} AS w FROM benchmark),
win AS (SELECT DISTINCT item, n, w[i:i+n-1] AS g FROM (SELECT item, w, least({WINDOW}, len(w)) AS n, unnest(range(1, len(w) - least({WINDOW}, len(w)) + 2)) AS i FROM items WHERE len(w) > 0)),
d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
grams AS (SELECT doc_id, n, i, w[i:i+n-1] AS g FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d, (SELECT DISTINCT n FROM win) WHERE len(w) >= n)),
hits AS (SELECT doc_id, item, i, n FROM grams JOIN win USING (n, g)),
hit AS (SELECT doc_id, count(DISTINCT i + k) AS n_hit FROM hits, range({WINDOW}) r(k) WHERE k < n GROUP BY doc_id),
who AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM hits) GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN hit ON hit.doc_id = d.doc_id LEFT JOIN who ON who.doc_id = d.doc_id
"""
