"""N-gram Jaccard join by token-combination prefixes.

A document is its set of five-word shingles. All shingles are counted over the
whole corpus; a shingle that only one class of equal sets holds (the bulk) can
link nothing and is never indexed, it only uses up its set's prefix. Sets whose
prefix consists of such shingles are done. The others order what they share from
rare to frequent. Rare shingles are indexed singly; frequent ones are dealt into
groups by hash, and the prefix is extended until two similar sets must share k
shingles of some group, so combinations of k are indexed: pairs of frequent ones,
triples of very frequent ones.

Every set is verified against the first set of each of its index entries. What
that links is one component already. Only entries whose other sets are still in
several components go on: they tie these sets into clusters, whose sets are verified
against each other in blocks of bounded size, all of two blocks at once by matrix
products, and a spanning forest of the links that hold leaves a block. Entries are
never expanded into pairs, and no link between different texts is lost for the
components.

Shuffled postings are packed: a row carries the shingles that one chunk of
documents has in one hash range, in six bytes each, and what a range answers goes
back in one row for each partition of classes. A shingle that very many sets hold
is not gathered anywhere: it is known to be shared from what the chunks count, and
comes last in the order of all of them.

Defined cases: null or empty text has no words, an empty set and links with
nothing; fewer than five words are one shingle; repeated rows and copies are one
class and linked; the component of a row without doc_id among others has the
smallest known doc_id; an empty table gives an empty result. Sets are compared by
64-bit hashes of their shingles, classes by 128-bit hashes of their sets. Links in
longer chains than ``components.MAX_ROUNDS`` rounds of halving settle raise an error.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C
from .components import components

WORDS = 5
#: Two sets link when 100 * intersection >= PERCENT * union.
PERCENT = 75
#: Postings of about so many shingles are counted by one task, in so many parts.
BUCKET_SHINGLES, PARTS = 3_000_000, 2
MIN_BUCKETS, MAX_BUCKETS = 1 << 4, 1 << 16
#: A shingle that, by the chunks that count it for CHUNK_SETS sets or more, so many
#: sets hold (and one in MOST_HOT of all shingles) is not gathered to be counted.
CHUNK_SETS, HOT_SETS, MOST_HOT = 4, 1 << 14, 1 << 20
#: A shingle is frequent when at least 2**FREQUENT classes hold it, very frequent
#: from 2**VERY on; it is indexed in combinations of two, or of three.
FREQUENT, VERY, HOTTEST = 3, 10, 255
#: Sets of a length band from this size on index combinations, one group of each
#: kind for so many shingles of the set.
PAIRED_FROM, PER_GROUP = 24, 12
#: Sets of a block, and holders from which a shingle is counted by matrix product.
BLOCK_SETS, DENSE = 1024, 16
_U = np.uint64
_LOW = _U((1 << 48) - 1)


def shingles(texts: list[bytes], words: int = WORDS):
    """Distinct shingle hashes of each text, ordered: (hash, text, sizes)."""
    h, doc, _, _, first = C.split_words(texts, "space")
    n = np.diff(first)
    k = _U(0xD6E8FEB86659FD93)
    rolled = np.zeros(len(h), _U)
    with np.errstate(over="ignore"):
        for i in range(words):
            part = np.zeros(len(h), _U)
            part[: max(0, len(h) - i)] = h[i:]
            rolled = rolled * k + part
    left = first[1:][doc] - np.arange(len(h))
    whole = C.mix(rolled[left >= words])
    of = doc[left >= words]
    short = np.flatnonzero((n > 0) & (n < words))
    extra = np.zeros(len(short), _U)
    for j, d in enumerate(short.tolist()):
        value = int(n[d])
        for x in h[first[d] : first[d + 1]].tolist():
            value = (value * int(k) + x) & 0xFFFFFFFFFFFFFFFF
        extra[j] = value
    s, of = np.concatenate((whole, C.mix(extra + _U(1)))), np.concatenate((of, short))
    order = np.lexsort((s, of))
    s, of = s[order], of[order]
    new = np.ones(len(s), bool)
    new[1:] = (s[1:] != s[:-1]) | (of[1:] != of[:-1])
    s, of = s[new], of[new]
    return s, of, np.bincount(of, minlength=len(texts)).astype(np.int64)


def class_keys(s: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit hashes of each set; 0 for an empty one."""
    end = np.cumsum(sizes)
    out = []
    for salt in (0x9FB21C651E98DF25, 0xC2B2AE3D27D4EB4F):
        sums = np.concatenate((np.zeros(1, _U), np.cumsum(C.mix(s ^ _U(salt)))))
        out.append(np.where(sizes > 0, C.mix(sums[end] - sums[end - sizes] + sizes.astype(_U)), _U(0)))
    return out[0], out[1]


def _first_of_each(key: np.ndarray, of: np.ndarray) -> np.ndarray:
    """Which shingles belong to the first text of their class in a chunk."""
    fresh = np.zeros(len(key), bool)
    fresh[np.unique(key, return_index=True)[1]] = True
    return fresh[of]


def sets(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, n_shingles and the two class keys of every row; and, with ``many``
    true, a shingle (k1) that n_shingles sets of one chunk hold."""
    schema = pa.schema([("many", pa.bool_()), ("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("k1", pa.int64()), ("k2", pa.int64())])

    def run(batches):
        for batch in C.chunks(batches):
            s, of, n = shingles(C.utf8(batch.column("text")), words)
            a, b = class_keys(s, n)
            yield C.batch_of(schema, np.zeros(len(n), bool), batch.column("doc_id"), n, a.view(np.int64), b.view(np.int64))
            token = np.sort(s[_first_of_each(a, of)])
            first = np.flatnonzero(np.concatenate(([True], token[1:] != token[:-1]))) if len(token) else np.zeros(0, np.int64)
            count = np.diff(np.append(first, len(token)))
            many = count >= CHUNK_SETS
            if many.any():
                k = int(many.sum())
                yield C.batch_of(schema, np.ones(k, bool), pa.nulls(k, pa.int64()), count[many], token[first[many]].view(np.int64), pa.nulls(k, pa.int64()))

    return C.id_text(docs).mapInArrow(run, "many boolean, doc_id long, n_shingles long, k1 long, k2 long")


def _six(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x.astype("<u8")).view(np.uint8).reshape(-1, 8)[:, :6]


def _from_six(raw: bytes) -> np.ndarray:
    out = np.zeros((len(raw) // 6, 8), np.uint8)
    out[:, :6] = np.frombuffer(raw, np.uint8).reshape(-1, 6)
    return out.view("<u8").ravel()


def _breaks(*columns: np.ndarray) -> np.ndarray:
    """Where a run of equal values begins."""
    new = np.ones(len(columns[0]), bool)
    if len(new):
        new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
    return np.flatnonzero(new)


_POST = pa.schema([("bucket", pa.int32()), ("keys", pa.binary()), ("runs", pa.binary()), ("tokens", pa.binary()), ("home", pa.binary())])


def postings(docs: DataFrame, buckets: int, hot: np.ndarray, words: int = WORDS) -> DataFrame:
    """Packed postings by hash range: keys (class of each run), runs (shingles of
    each run), the shingles' low 48 bits; and ``home``, (class, size of its set)
    of the classes whose key falls into the range. Hot shingles have a range of
    their own for every chunk, below 0."""
    sent = docs.sparkSession.sparkContext.broadcast(hot)

    def run(batches):
        hot, chunk = sent.value, TaskContext.get().partitionId() << 32
        for batch in C.chunks(batches):
            s, of, n = shingles(C.utf8(batch.column("text")), words)
            key, _ = class_keys(s, n)
            keep = _first_of_each(key, of)
            s, of = s[keep], of[keep]
            if not len(s):
                continue
            bucket = ((s >> _U(48)) % _U(buckets)).astype(np.int64)
            chunk += 1
            if len(hot):
                bucket[hot[np.minimum(np.searchsorted(hot, s), len(hot) - 1)] == s] = -1
            order = np.argsort(bucket.astype(np.int32), kind="stable")
            s, of, bucket = s[order], of[order], bucket[order]
            new = _breaks(bucket, of)
            long = -(-np.diff(np.append(new, len(s))) // 65535)
            new = np.repeat(new, long) + 65535 * (np.arange(int(long.sum())) - np.repeat(np.cumsum(long) - long, long))
            at = np.append(new, len(s))
            first = _breaks(bucket[new])
            # hot shingles have eight bytes each
            raw, wide = _six(s & _LOW).tobytes(), s[: int((bucket < 0).sum())].astype("<u8").tobytes()
            keys, runs = key[of[new]].astype("<u8").tobytes(), np.diff(at).astype("<u2").tobytes()
            stop = np.append(first[1:], len(new))
            rows = {}
            for a, b in zip(first.tolist(), stop.tolist()):
                k = int(bucket[at[a]])
                rows[k] = [keys[8 * a : 8 * b], runs[2 * a : 2 * b], raw[6 * at[a] : 6 * at[b]] if k >= 0 else wide[8 * at[a] : 8 * at[b]], b""]
            own = np.unique(of)
            home = (key[own] % _U(buckets)).astype(np.int64)
            order = np.argsort(home, kind="stable")
            own, home = own[order], home[order]
            pairs = np.stack([key[own], n[own].astype(_U)], 1).astype("<u8").tobytes()
            first = _breaks(home)
            for a, b in zip(first.tolist(), np.append(first[1:], len(own)).tolist()):
                rows.setdefault(int(home[a]), [b"", b"", b"", b""])[3] = pairs[16 * a : 16 * b]
            yield C.batch_of(_POST, *map(list, zip(*((k if k >= 0 else -1 - int(C.mix(np.array([chunk], _U))[0] >> _U(34)), *r) for k, r in rows.items()))))

    return C.id_text(docs).select("text").mapInArrow(run, "bucket int, keys binary, runs binary, tokens binary, home binary")


_SHARED = pa.schema([("target", pa.int32()), ("bucket", pa.int32()), ("keys", pa.binary()), ("runs", pa.binary()), ("tokens", pa.binary()), ("ranks", pa.binary()), ("home", pa.binary())])
_SHARED_SQL = "target int, bucket int, keys binary, runs binary, tokens binary, ranks binary, home binary"


def _packed(bucket: int, targets: int, key: np.ndarray, token: np.ndarray, rank: np.ndarray, home: np.ndarray, wide: bool = False) -> pa.Table:
    """One row for each partition of classes that has something in a range."""
    to = (C.mix(key) % _U(targets)).astype(np.int64)
    order = np.lexsort((key, to))
    key, token, rank, to = key[order], token[order], rank[order], to[order]
    new = _breaks(key)
    raw = token.astype("<u8").tobytes() if wide else _six(token).tobytes()
    w, ranks = 8 if wide else 6, rank.tobytes()
    at = np.append(new, len(key))
    keys, runs = key[new].astype("<u8").tobytes(), np.diff(at).astype("<u4").tobytes()
    first = _breaks(to[new])
    rows = {int(to[at[a]]): [keys[8 * a : 8 * b], runs[4 * a : 4 * b], raw[w * at[a] : w * at[b]], ranks[at[a] : at[b]], b""] for a, b in zip(first.tolist(), np.append(first[1:], len(new)).tolist())}
    to = (C.mix(home[:, 0]) % _U(targets)).astype(np.int64)
    order = np.argsort(to, kind="stable")
    home, to = home[order], to[order]
    first = _breaks(to)
    for a, b in zip(first.tolist(), np.append(first[1:], len(to)).tolist()):
        rows.setdefault(int(to[a]), [b"", b"", b"", b"", b""])[4] = home[a:b].astype("<u8").tobytes()
    if not rows:
        return pa.Table.from_batches([], schema=_SHARED)
    return pa.Table.from_batches([C.batch_of(_SHARED, *map(list, zip(*((t, bucket, *r) for t, r in rows.items()))))])


def _shared(targets: int):
    """Of one hash range: the shingles that at least two classes hold, by class,
    each with the logarithm of its number of classes."""

    def run(table: pa.Table) -> pa.Table:
        bucket = table.column("bucket")[0].as_py()
        col = {c: b"".join(table.column(c).to_pylist()) for c in ("keys", "runs", "tokens", "home")}
        home = np.frombuffer(col["home"], "<u8").reshape(-1, 2)
        key = np.repeat(np.frombuffer(col["keys"], "<u8"), np.frombuffer(col["runs"], "<u2"))
        if bucket < 0:  # one chunk's hot shingles: shared, as known already
            token = np.frombuffer(col["tokens"], "<u8")
            return _packed(bucket, targets, key, token, np.full(len(token), HOTTEST, np.uint8), home, wide=True)
        token = _from_six(col["tokens"])
        del col
        found = []
        for part in range(PARTS):
            of = np.flatnonzero((token >> _U(40)) % _U(PARTS) == part)
            t = token[of]
            order = np.argsort(t)
            t, of = t[order], of[order]
            first = _breaks(t)
            count = np.diff(np.append(first, len(t)))
            some = np.repeat(count > 1, count)
            t, k = t[some], key[of[some]]
            order = np.lexsort((k, t))
            t, k = t[order], k[order]
            once = _breaks(t, k)  # a class once, however many chunks have it
            t, k = t[once], k[once]
            first = _breaks(t)
            count = np.diff(np.append(first, len(t)))
            rank, some = np.repeat(np.floor(np.log2(np.maximum(count, 1))).astype(np.uint8), count), np.repeat(count > 1, count)
            found.append((k[some], t[some], rank[some]))
        k, t, rank = (np.concatenate(x) for x in zip(*found))
        return _packed(bucket, targets, k, t, rank, home)

    return run


def least_overlap(n):
    """Shingles that a set of n shares with any set it links with, at least."""
    return (PERCENT * n + 99) // 100


_LIVE = pa.schema([("key", pa.int64()), ("n", pa.int32()), ("shared", pa.binary()), ("rank", pa.binary())])


def _gather(table: pa.Table) -> pa.Table:
    """Of one partition of classes: each class's shared shingles together, if they
    can still link it: its lonely shingles do not fill its prefix."""
    col = {c: table.column(c).to_pylist() for c in table.column_names}
    home = np.frombuffer(b"".join(col["home"]), "<u8").reshape(-1, 2)
    known, at = np.unique(home[:, 0], return_index=True)
    key = np.repeat(np.frombuffer(b"".join(col["keys"]), "<u8"), np.frombuffer(b"".join(col["runs"]), "<u4"))
    if not len(key):
        return pa.Table.from_batches([], schema=_LIVE)
    token = np.concatenate([_from_six(t) | (_U(b) << _U(48)) if b >= 0 else np.frombuffer(t, "<u8") for b, t in zip(col["bucket"], col["tokens"])])
    rank = np.frombuffer(b"".join(col["ranks"]), np.uint8)
    del col
    order = np.lexsort((token, rank, key))
    key, token, rank = key[order], token[order], rank[order]
    once = _breaks(key, token)  # a hot shingle comes from every chunk that has the class
    key, token, rank = key[once], token[once], rank[once]
    first = _breaks(key)
    stop = np.append(first[1:], len(key))
    n = home[at[np.searchsorted(known, key[first])], 1].astype(np.int64)
    live = stop - first >= least_overlap(n)
    first, stop, n = first[live], stop[live], n[live]
    raw, ranks = token.astype("<u8").tobytes(), rank.tobytes()
    cut = lambda data, w: [data[w * a : w * b] for a, b in zip(first.tolist(), stop.tolist())]
    return pa.Table.from_batches([C.batch_of(_LIVE, key[first].view(np.int64), n.astype(np.int32), cut(raw, 8), cut(ranks, 1))])


def _edges(most: int) -> list[int]:
    """Lower ends of the length bands; sets that link are at most a band apart."""
    out = [1]
    while out[-1] <= most:
        out.append(out[-1] * 100 // PERCENT + 1)
    return out


def _combined(t: np.ndarray, g: np.ndarray, k: int, salt) -> np.ndarray:
    """Hashes of all combinations of k shingles of one group."""
    order = np.lexsort((t, g))
    t, g = t[order], g[order]
    at = np.arange(len(t))
    held = C.mix(t ^ salt)
    for _ in range(k - 1):  # each is extended by every later shingle of its group
        end = np.searchsorted(g, g[at], side="right")
        more = end - at - 1
        start = np.repeat(at + 1, more)
        step = np.arange(int(more.sum())) - np.repeat(np.cumsum(more) - more, more)
        held, at = C.mix(np.repeat(held, more) + t[start + step]), start + step
    return held


def signatures(n: int, tokens: np.ndarray, rank: np.ndarray, edges: np.ndarray) -> np.ndarray:
    """Index entries of a set whose shared shingles come rare ones first."""
    own = int(np.searchsorted(edges, n, side="right")) - 1
    spare = n - int(least_overlap(n)) - (n - len(tokens))  # shared shingles a partner may lack
    out = []
    for band in (own, own + 1):
        salt = _U(((band + 1) * 0x9E3779B97F4A7C15) & 0xFFFFFFFFFFFFFFFF)
        low = int(edges[band])
        # 1: indexed singly, 2 and 3: in combinations of so many
        kind = 1 + (rank >= FREQUENT).astype(np.int64) + (rank >= VERY) if low >= PAIRED_FROM else np.ones(len(tokens), np.int64)
        groups = max(1, low // PER_GROUP)
        group = (C.mix(tokens ^ salt) % _U(groups)).astype(np.int64) * 4 + kind
        # what each shingle adds to the number that a partner without any entry lacks:
        # of a group, it may hold one less than a combination has
        order = np.argsort(group, kind="stable")
        first = np.flatnonzero(np.concatenate(([True], np.diff(group[order]) != 0)))
        nth = np.empty(len(tokens), np.int64)
        nth[order] = np.arange(len(tokens)) - np.repeat(first, np.diff(np.append(first, len(tokens))))
        adds = nth >= kind - 1
        end = int(np.searchsorted(np.cumsum(adds), spare + 1)) + 1
        t, f, g = tokens[:end], kind[:end], group[:end]
        out.append(C.mix(t[f == 1] + salt))
        for k in (2, 3):
            out.append(_combined(t[f == k], g[f == k], k, salt))
    return np.unique(np.concatenate(out))


def _index(live: DataFrame, edges: list[int]) -> DataFrame:
    schema = pa.schema([("entry", pa.int64()), ("key", pa.int64())])
    ends = np.array(edges)

    def run(batches):
        for batch in batches:
            held, owners, size = [], [], 0
            for key, n, shared, rank in zip(*(batch.column(c).to_pylist() for c in ("key", "n", "shared", "rank"))):
                got = signatures(n, np.frombuffer(shared, "<u8"), np.frombuffer(rank, np.uint8), ends).view(np.int64)
                held.append(got)
                owners.append(np.full(len(got), key, np.int64))
                size += len(got)
                if size > 1 << 18:
                    yield C.batch_of(schema, np.concatenate(held), np.concatenate(owners))
                    held, owners, size = [], [], 0
            if held:
                yield C.batch_of(schema, np.concatenate(held), np.concatenate(owners))

    return live.mapInArrow(run, "entry long, key long")


_TIE = pa.schema([("entry", pa.int64()), ("key", pa.int64()), ("head", pa.int64())])


def _ties(batches):
    """Rows ordered by entry: each set with its entry's first one."""
    last = head = None
    for batch in batches:
        entry, key = batch.column("entry").to_numpy(), batch.column("key").to_numpy()
        if not len(entry):
            continue
        new = np.concatenate(([last is None or entry[0] != last], entry[1:] != entry[:-1]))
        if new[0]:
            head = key[0]
        first = np.concatenate(([head], key[new][1:] if new[0] else key[new]))
        of = first[np.cumsum(new) - (1 if new[0] else 0)]
        last, head = entry[-1], of[-1]
        tied = of != key
        if tied.any():
            yield C.batch_of(_TIE, entry[tied], key[tied], of[tied])


def _hold(batches):
    """Of pairs of sets: those that link."""
    for batch in batches:
        col = {c: batch.column(c).to_pylist() for c in batch.schema.names}
        out = []
        for a, n, x, b, m, y in zip(*(col[c] for c in ("a", "n", "x", "b", "m", "y"))):
            both = len(np.intersect1d(np.frombuffer(x, "<u8"), np.frombuffer(y, "<u8"), assume_unique=True))
            if 100 * both >= PERCENT * (n + m - both):
                out.append((a, b))
        if out:
            yield C.batch_of(_BLOCK, *map(list, zip(*out)))


_BLOCK = pa.schema([("a", pa.int64()), ("b", pa.int64())])


def block_links(keys: np.ndarray, sizes: np.ndarray, sets: list[np.ndarray]) -> list[tuple[int, int]]:
    """Links among the sets of a block, as a spanning forest of their components.
    Intersections are counted for all sets at once: by matrix products for
    shingles that many hold, by pairing the holders for the rest."""
    m = len(sets)
    owner = np.repeat(np.arange(m), [len(x) for x in sets])
    token = np.concatenate(sets)
    order = np.argsort(token, kind="stable")
    token, owner = token[order], owner[order]
    first = np.flatnonzero(np.concatenate(([True], token[1:] != token[:-1])))
    count = np.diff(np.append(first, len(token)))
    both = np.zeros(m * m, np.int64)
    many = count >= DENSE
    few = np.repeat(~many, count)
    t, o = token[few], owner[few]
    for step in range(1, min(DENSE, m)):
        same = t[step:] == t[:-step]
        x, y = o[step:][same], o[:-step][same]
        both += np.bincount(np.minimum(x, y) * m + np.maximum(x, y), minlength=m * m)
    both = both.reshape(m, m)
    both = both + both.T
    held, column = owner[~few], np.repeat(np.arange(int(many.sum())), count[many])
    for at in range(0, int(many.sum()), 2048):
        part = (column >= at) & (column < at + 2048)
        grid = np.zeros((m, 2048), np.float32)
        grid[held[part], column[part] - at] = 1.0
        both += np.rint(grid @ grid.T).astype(np.int64)
    np.fill_diagonal(both, 0)
    linked = 100 * both >= PERCENT * (sizes[:, None] + sizes[None, :] - both)
    np.fill_diagonal(linked, False)
    out, fresh = [], np.ones(m, bool)
    for i in range(m):
        if fresh[i]:
            fresh[i], todo = False, [i]
            while todo:
                at = todo.pop()
                near = np.flatnonzero(linked[at] & fresh)
                fresh[near] = False
                todo += near.tolist()
                out += [(int(keys[at]), int(keys[j])) for j in near.tolist()]
    return out


def _blocks(batches):
    """Rows ordered by entry and pair of blocks: the links of each."""
    held: list[tuple] = []

    def close():
        if len(held) < 2:
            return []
        keys, sizes, sets = zip(*(r[1:] for r in held))
        return block_links(np.array(keys, np.int64), np.array(sizes, np.int64), [np.frombuffer(x, "<u8") for x in sets])

    for batch in batches:
        out = []
        for row in zip(zip(*(batch.column(c).to_pylist() for c in ("entry", "i", "j"))), *(batch.column(c).to_pylist() for c in ("key", "n", "shared"))):
            if held and row[0] != held[0][0]:
                out += close()
                held = []
            held.append(row)
        if out:
            yield C.batch_of(_BLOCK, *map(list, zip(*out)))
    if out := close():
        yield C.batch_of(_BLOCK, *map(list, zip(*out)))


def links(docs: DataFrame, total: int, hot: np.ndarray, words: int = WORDS) -> DataFrame:
    """Verified links between classes (a, b: class keys), enough of them to give
    the components."""
    spark = docs.sparkSession
    buckets = MIN_BUCKETS
    while buckets * BUCKET_SHINGLES < total and buckets < MAX_BUCKETS:
        buckets *= 2
    targets = max(buckets, int(spark.conf.get("spark.sql.shuffle.partitions")))
    packed = postings(docs, buckets, hot, words).repartition(buckets, "bucket").groupBy("bucket").applyInArrow(_shared(targets), _SHARED_SQL)
    live = packed.repartition(targets, "target").groupBy("target").applyInArrow(_gather, "key long, n int, shared binary, rank binary")
    live = C.materialize(live, "jaccard-live")
    most = live.agg(F.max("n")).first()[0]
    if most is None:
        return spark.createDataFrame([], "a long, b long")
    entries = _index(live, _edges(2 * most + 2)).repartition("entry").sortWithinPartitions("entry", "key")
    ties = C.materialize(entries.mapInArrow(_ties, "entry long, key long, head long"), "jaccard-ties")
    one = live.select(F.col("key").alias("a"), "n", F.col("shared").alias("x"))
    two = live.select(F.col("key").alias("b"), F.col("n").alias("m"), F.col("shared").alias("y"))
    met = ties.select(F.col("key").alias("a"), F.col("head").alias("b")).distinct()
    first = C.materialize(met.join(two.hint("merge"), "b").join(one.hint("merge"), "a").select("a", "n", "x", "b", "m", "y").mapInArrow(_hold, "a long, b long"), "jaccard-links")
    return first.unionByName(C.materialize(_others(live, ties, components(first)), "jaccard-links"))


def _others(live: DataFrame, ties: DataFrame, found: DataFrame) -> DataFrame:
    """Links among the sets of an entry besides its first one, where these are in
    several components so far. Such entries tie their sets into clusters; the sets
    of a cluster are verified once, however many entries they share."""
    rows = ties.select("entry", "key").join(found.select(F.col("node").alias("key"), "root").hint("merge"), "key", "left").select("entry", "key", F.coalesce("root", "key").alias("root"))
    state = rows.groupBy("entry").agg(F.min("root").alias("low"), F.max("root").alias("high"), F.min("key").alias("first")).where("low <> high")
    open_ = C.materialize(ties.select("entry", "key").join(state.select("entry", "first").hint("merge"), "entry").select("key", "first").distinct(), "jaccard-open")
    clusters = C.materialize(components(open_.select(F.col("key").alias("a"), F.col("first").alias("b"))), "jaccard-clusters").select(F.col("node").alias("key"), F.col("root").alias("entry"))
    count = clusters.groupBy("entry").agg(F.ceil(F.count("*") / BLOCK_SETS).cast("int").alias("blocks"))
    rows = live.select("key", "n", "shared").join(clusters.hint("merge"), "key").join(count.hint("merge"), "entry")
    rows = rows.withColumn("own", F.pmod(F.xxhash64("key"), F.col("blocks")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    rows = rows.select("entry", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "key", "n", "shared")
    rows = rows.repartition("entry", "i", "j").sortWithinPartitions("entry", "i", "j", "key")
    return rows.mapInArrow(_blocks, "a long, b long")


def linked(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of docs."""
    got = C.materialize(sets(docs, words), "jaccard-sets")
    heads = got.where("not many").drop("many")
    total = heads.agg(F.sum("n_shingles")).first()[0] or 0
    hot = got.where("many").groupBy("k1").agg(F.sum("n_shingles").alias("n")).where(F.col("n") >= max(HOT_SETS, total // MOST_HOT)).select("k1").collect()  # below MOST_HOT
    hot = np.sort(np.array([r.k1 for r in hot], np.int64).view(_U))
    classes = heads.where("n_shingles > 0").groupBy("k1", "k2").agg(F.min("doc_id").alias("first"))
    found = components(links(docs, total, hot, words))
    roots = classes.join(found.select(F.col("node").alias("k1"), "root"), "k1", "left").withColumn("root", F.coalesce("root", "k1"))
    least = roots.groupBy("root").agg(F.min("first").alias("component_id"))
    by_class = roots.join(least, "root").select(F.col("k1").alias("c1"), F.col("k2").alias("c2"), "component_id")
    full = heads.where("n_shingles > 0")
    full = full.join(by_class, (F.col("k1") == F.col("c1")) & (F.col("k2") == F.col("c2"))).select("doc_id", "n_shingles", "component_id")
    return full.unionByName(heads.where("n_shingles = 0").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id")))


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows, all columns, whose doc_id is the smallest of its component; rows
    without doc_id stay."""
    gone = linked(docs).where("component_id <> doc_id").select(F.col("doc_id").alias("gone_id")).distinct()
    plain = docs.select(*(F.col(c).alias(f"c{i}") for i, c in enumerate(docs.columns)))
    key = f"c{docs.columns.index('doc_id')}"
    kept = plain.join(gone.hint("merge"), F.col(key) == F.col("gone_id"), "left_anti")
    return kept.select(*(F.col(f"c{i}").alias(c) for i, c in enumerate(docs.columns)))


def op2_jaccard(spark, sf_dir) -> DataFrame:
    return linked(C.table(spark, sf_dir, "documents"))


_WORDS = "regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+')"
SQL = f"""
WITH RECURSIVE d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(w) < {WORDS} THEN w ELSE w[i:i+{WORDS - 1}] END AS g
      FROM (SELECT doc_id, w, unnest(range(1, greatest(2, len(w) - {WORDS - 2}))) AS i FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b USING (g) WHERE a.doc_id < b.doc_id GROUP BY ALL),
e AS (SELECT x, y FROM p JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * c >= {PERCENT} * (nx.n + ny.n - c)),
both_ways AS (SELECT x, y FROM e UNION ALL SELECT y, x FROM e),
reach AS (SELECT doc_id, doc_id AS r FROM d UNION SELECT reach.doc_id, y FROM reach JOIN both_ways ON r = x)
SELECT d.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, m AS component_id
FROM d LEFT JOIN n ON n.doc_id = d.doc_id JOIN (SELECT doc_id, min(r) AS m FROM reach GROUP BY doc_id) q ON q.doc_id = d.doc_id
"""
