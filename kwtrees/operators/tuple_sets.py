"""Tuple sets: of each relation, the tuples that hold a query word, scored.

Scores come from an index (postings of the query's words only) or straight from
the base relation. What the planner needs to know of a set is gathered in one
small aggregate: sizes and top scores by block and by keyword mask."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..catalog import Catalog
from ..functions.score import attr_score, micro
from ..functions.text import tokenize
from ..query import KeywordQuery

#: Distinct scores up to which blocks follow the exact score histogram.
EXACT_SCORES = 4096


@dataclass
class TupleSet:
    """``frame``: tid, score_u, kwmask, block and the relation's join columns."""

    rel: str
    frame: DataFrame
    blocks: list[tuple[int, int]] = field(default_factory=list)  # (tuples, top score) by block
    held: list[DataFrame] = field(default_factory=list)  # persisted frames behind ``frame``
    masks: dict[int, tuple[int, int]] = field(default_factory=dict)  # mask: (tuples, top score)
    cells: dict[tuple[int, int], int] = field(default_factory=dict)  # (block, mask): tuples

    @property
    def size(self) -> int:
        return sum(n for n, _ in self.blocks)

    @property
    def top(self) -> int:
        return self.blocks[0][1] if self.blocks else 0

    def mask_counts(self, first: int = 0, last: int = 1 << 30) -> dict[int, int]:
        """Tuples by keyword mask in blocks ``first`` to ``last``."""
        out: dict[int, int] = {}
        for (block, mask), n in self.cells.items():
            if first <= block <= last:
                out[mask] = out.get(mask, 0) + n
        return out

    def close(self) -> None:
        """Release the kept tuples."""
        self.frame.unpersist()
        for df in self.held:
            df.unpersist()

    def word_counts(self, m: int) -> list[int]:
        return [sum(n for mask, (n, _) in self.masks.items() if mask >> b & 1) for b in range(m)]


def _frequency(tokens: str, term: str):
    return F.size(F.filter(tokens, lambda x: x == F.lit(term)))


def scored(catalog: Catalog, rel: str, query: KeywordQuery, scorer: str = "eq1") -> DataFrame | None:
    """tid, score_u, kwmask of a relation's matching tuples, from the relation."""
    attrs = catalog.relations[rel].text
    if not attrs or not query.terms:
        return None
    base = catalog.frame(rel).select("tid", *attrs)
    found = base.select("tid", *(F.char_length(a).alias(f"dl_{i}") for i, a in enumerate(attrs)), *(tokenize(a).alias(f"tk_{i}") for i, a in enumerate(attrs)))
    cells = [(i, j) for i in range(len(attrs)) for j in range(query.m)]
    found = found.select("tid", *(f"dl_{i}" for i in range(len(attrs))), *(_frequency(f"tk_{i}", query.terms[j]).alias(f"tf_{i}_{j}") for i, j in cells))
    row = found.agg(F.count("*").alias("n"), *(F.avg(f"dl_{i}").alias(f"av_{i}") for i in range(len(attrs))), *(F.count_if(F.col(f"tf_{i}_{j}") > 0).alias(f"df_{i}_{j}") for i, j in cells)).first()
    live = [(i, j) for i, j in cells if row[f"df_{i}_{j}"]]
    if not live:
        return None
    total = None
    for i, j in live:
        part = attr_score(F.col(f"tf_{i}_{j}"), F.col(f"dl_{i}"), row[f"av_{i}"], row["n"], row[f"df_{i}_{j}"], scorer=scorer)
        total = part if total is None else total + part
    mask = None
    for j in sorted({j for _, j in live}):
        has = None
        for i in (i for i, q in live if q == j):
            has = F.col(f"tf_{i}_{j}") > 0 if has is None else has | (F.col(f"tf_{i}_{j}") > 0)
        bit = F.when(has, F.lit(1 << j)).otherwise(F.lit(0)).cast("bigint")
        mask = bit if mask is None else mask.bitwiseOR(bit)
    return found.select("tid", micro(total).alias("score_u"), mask.alias("kwmask")).where("kwmask > 0")


def summarize(rel: str, rows: DataFrame, catalog: Catalog | None = None, first_block: int = 64, rows_per_block: int | None = None, keep: bool = True) -> TupleSet:
    """Attach join columns, deal the tuples into score blocks (ties never
    straddle an edge) and gather the summary. ``rows_per_block`` makes blocks of
    so many tuples in (score, tid) order instead, for small sets."""
    if rows_per_block:
        at = F.row_number().over(Window.orderBy(F.desc("score_u"), "tid")) - 1
        rows = rows.withColumn("block", F.floor(at / rows_per_block).cast("int"))
    else:
        edges = _edges(rows, first_block)
        block = F.lit(len(edges)).cast("int")
        for i in range(len(edges) - 1, -1, -1):
            block = F.when(F.col("score_u") >= edges[i], F.lit(i)).otherwise(block)
        rows = rows.withColumn("block", block.cast("int"))
    if catalog is not None:
        rows = rows.join(catalog.keys(rel), "tid")
    if keep:
        rows = rows.persist(StorageLevel.MEMORY_AND_DISK)
    got = rows.groupBy("block", "kwmask").agg(F.count("*").alias("n"), F.max("score_u").alias("top")).collect()
    out = TupleSet(rel, rows)
    tops: dict[int, list] = {}
    for r in got:
        n, top = tops.setdefault(r.block, [0, 0])
        tops[r.block] = [n + r.n, max(top, r.top)]
        n, top = out.masks.get(r.kwmask, (0, 0))
        out.masks[r.kwmask] = (n + r.n, max(top, r.top))
    out.blocks = [tuple(tops[b]) for b in sorted(tops)]
    to = {b: i for i, b in enumerate(sorted(tops))}
    out.cells = {(to[r.block], r.kwmask): r.n for r in got}
    if sorted(tops) != list(range(len(tops))):  # number the blocks without gaps
        out.held.append(rows)
        out.frame = rows.replace(to, subset=["block"]) if to else rows
    return out


def _edges(rows: DataFrame, first: int) -> list[int]:
    """Lower score ends of blocks of about first, 2*first, 4*first ... tuples."""
    counts = rows.groupBy("score_u").count().orderBy(F.desc("score_u")).limit(EXACT_SCORES + 1).collect()
    edges: list[int] = []
    if len(counts) <= EXACT_SCORES:
        held, want = 0, first
        for r in counts:
            held += r["count"]
            if held >= want:
                edges.append(r["score_u"])
                held, want = 0, 2 * want
        return edges
    total = rows.count()
    shares, at, want = [], 0, first
    while at + want < total:
        at, want = at + want, 2 * want
        shares.append(1.0 - at / total)
    got = rows.agg(F.percentile_approx("score_u", shares, 100_000)).first()[0]
    return sorted(set(got), reverse=True)


def tuple_sets(catalog: Catalog, query: KeywordQuery, index=None, rels=None, scorer: str = "eq1", **blocks) -> dict[str, TupleSet]:
    """The non-empty tuple sets of a query, by relation."""
    out = {}
    for rel in rels or catalog.relations:
        rows = index.scored(rel, query, scorer) if index is not None else scored(catalog, rel, query, scorer)
        if rows is not None:
            got = summarize(rel, rows, catalog, **blocks)
            if got.size:
                out[rel] = got
    return out


def search_column(df: DataFrame, key: str, column: str, terms: tuple[str, ...], k: int, semantics: str = "or", scorer: str = "eq1") -> DataFrame:
    """Ranked search of one column that the user names: tid, score, kwmask."""
    from ..catalog import Relation

    one = Catalog("column", {"t": Relation("t", lambda d: "", (column,))}, ()).over({"t": df.select(F.col(key).cast("bigint").alias("tid"), column)})
    query = KeywordQuery(terms, k, semantics)
    rows = scored(one, "t", query, scorer)
    if rows is None or k == 0:
        return df.sparkSession.createDataFrame([], "tid bigint, score double, kwmask bigint")
    if semantics == "and":
        rows = rows.where(F.col("kwmask") == query.full)
    return rows.orderBy(F.desc("score_u"), "tid").limit(k).select("tid", (F.col("score_u") / 1_000_000.0).alias("score"), "kwmask")
