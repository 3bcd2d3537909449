"""Relations, keys and schema graphs, and the presets over the given tables.

A relation is a named select over base tables with one BIGINT tuple id, its key
columns and its text columns. Foreign keys are declared (Spark keeps none) and
checked by anti-joins. Definitions are written once as SQL that Spark and other
engines both read; the few functions that differ are spelled by ``Dialect``.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Dialect:
    """How an engine spells what the portable definitions need."""

    name: str

    def hash60(self, *columns: str) -> str:
        """A 60-bit integer from the text of some columns."""
        text = "concat_ws('|', " + ", ".join(f"CAST({c} AS {'STRING' if self.name == 'spark' else 'VARCHAR'})" for c in columns) + ")"
        part = f"substr(md5({text}), 1, 15)"
        return f"CAST(conv({part}, 16, 10) AS BIGINT)" if self.name == "spark" else f"CAST(concat('0x', {part}) AS BIGINT)"

    def table(self, name: str) -> str:
        return "{" + name + "}" if self.name == "spark" else name


SPARK, ANSI = Dialect("spark"), Dialect("ansi")


@dataclass(frozen=True)
class Relation:
    name: str
    sql: Callable[[Dialect], str]
    text: tuple[str, ...] = ()
    keys: tuple[str, ...] = ()
    uses: tuple[str, ...] = ()


@dataclass(frozen=True)
class ForeignKey:
    """``fk_rel.fk_cols`` refers to ``pk_rel.pk_cols``."""

    edge: str
    pk_rel: str
    pk_cols: tuple[str, ...]
    fk_rel: str
    fk_cols: tuple[str, ...]


@dataclass
class Catalog:
    name: str
    relations: dict[str, Relation]
    foreign_keys: tuple[ForeignKey, ...]
    frames: dict[str, DataFrame] = field(default_factory=dict)

    def bind(self, spark: SparkSession, sf_dir: str) -> "Catalog":
        """The catalog over the tables of a folder; frames are lazy."""
        out = Catalog(self.name, self.relations, self.foreign_keys)
        tables: dict[str, DataFrame] = {}
        for r in self.relations.values():
            for t in r.uses:
                tables.setdefault(t, spark.read.parquet(f"{sf_dir}/{t}.parquet"))
            out.frames[r.name] = spark.sql(r.sql(SPARK), **{t: tables[t] for t in r.uses})
        return out

    def over(self, frames: dict[str, DataFrame]) -> "Catalog":
        """The catalog over given frames (each with its tid)."""
        return Catalog(self.name, self.relations, self.foreign_keys, dict(frames))

    def frame(self, rel: str) -> DataFrame:
        return self.frames[rel]

    def keys(self, rel: str) -> DataFrame:
        """tid and join columns only: text never reaches a join."""
        return self.frames[rel].select("tid", *self.join_columns(rel))

    def join_columns(self, rel: str) -> list[str]:
        cols = [c for f in self.foreign_keys for r, cs in ((f.pk_rel, f.pk_cols), (f.fk_rel, f.fk_cols)) if r == rel for c in cs]
        return list(dict.fromkeys(cols))

    def arcs(self, rel: str) -> Iterable[tuple[ForeignKey, str, bool]]:
        """(foreign key, other relation, whether rel holds it) at a relation."""
        for f in self.foreign_keys:
            if f.pk_rel == rel:
                yield f, f.fk_rel, False
            if f.fk_rel == rel:
                yield f, f.pk_rel, True

    def edge(self, name: str) -> ForeignKey:
        return next(f for f in self.foreign_keys if f.edge == name)

    def validate(self) -> dict[str, int]:
        """Orphans per foreign key and repeated tids per relation; all must be 0."""
        out = {}
        for f in self.foreign_keys:
            child = self.frames[f.fk_rel].select(*(F.col(c).alias(f"k{i}") for i, c in enumerate(f.fk_cols))).dropna()
            parent = self.frames[f.pk_rel].select(*(F.col(c).alias(f"k{i}") for i, c in enumerate(f.pk_cols)))
            out[f"orphans:{f.edge}"] = child.join(parent, [f"k{i}" for i in range(len(f.fk_cols))], "left_anti").count()
        for r, df in self.frames.items():
            out[f"repeated:{r}"] = df.groupBy("tid").count().where("count > 1").count()
        return out

    def graph(self, spark: SparkSession) -> DataFrame:
        """The schema graph as rows: edge, parent, child, columns."""
        rows = [(f.edge, f.pk_rel, ",".join(f.pk_cols), f.fk_rel, ",".join(f.fk_cols)) for f in self.foreign_keys]
        return spark.createDataFrame(rows, "edge string, parent string, parent_cols string, child string, child_cols string")


def infer_foreign_keys(frames: dict[str, DataFrame], candidates: Iterable[tuple[str, str, str, str]]) -> list[tuple[str, str, str, str]]:
    """Of (parent, column, child, column) candidates, those that hold in the data:
    the parent's column is unique and has every value of the child's."""
    out = []
    for parent, pc, child, cc in candidates:
        keys = frames[parent].select(F.col(pc).alias("k"))
        if keys.groupBy("k").count().where("count > 1").isEmpty() and frames[child].select(F.col(cc).alias("k")).dropna().join(keys, "k", "left_anti").isEmpty():
            out.append((parent, pc, child, cc))
    return out


def _rel(name, sql, text=(), uses=None) -> Relation:
    return Relation(name, sql, tuple(text), (), tuple(uses or (name,)))


def _plain(name: str, tid: str, cols: str, text=()) -> Relation:
    return _rel(name, lambda d: f"SELECT CAST({tid} AS BIGINT) AS tid, {cols} FROM {d.table(name)}", text)


def _fk(edge, pk_rel, pk, fk_rel, fk) -> ForeignKey:
    return ForeignKey(edge, pk_rel, tuple(pk.split(",")), fk_rel, tuple(fk.split(",")))


_LINE = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "CAST(l_quantity AS BIGINT)", "CAST(l_shipdate AS DATE)")
PART = _plain("part", "p_partkey", "p_partkey, p_name, p_brand, p_type", ("p_name", "p_brand", "p_type"))
CUSTOMER = _plain("customer", "c_custkey", "c_custkey, c_nationkey, c_name, c_mktsegment", ("c_mktsegment",))
SUPPLIER = _plain("supplier", "s_suppkey", "s_suppkey, s_nationkey, s_name", ("s_name",))
LINEITEM = _rel("lineitem", lambda d: f"SELECT {d.hash60(*_LINE)} AS tid, l_orderkey, l_partkey, l_suppkey FROM {d.table('lineitem')}")

TPCH = Catalog("tpch", {r.name: r for r in (
    _plain("region", "r_regionkey", "r_regionkey, r_name", ("r_name",)),
    _plain("nation", "n_nationkey", "n_nationkey, n_regionkey, n_name", ("n_name",)),
    CUSTOMER, SUPPLIER, PART,
    _plain("orders", "o_orderkey", "o_orderkey, o_custkey, o_orderstatus, o_orderpriority", ("o_orderpriority",)),
    LINEITEM,
)}, (
    _fk("nr", "region", "r_regionkey", "nation", "n_regionkey"),
    _fk("cn", "nation", "n_nationkey", "customer", "c_nationkey"),
    _fk("sn", "nation", "n_nationkey", "supplier", "s_nationkey"),
    _fk("oc", "customer", "c_custkey", "orders", "o_custkey"),
    _fk("lo", "orders", "o_orderkey", "lineitem", "l_orderkey"),
    _fk("lp", "part", "p_partkey", "lineitem", "l_partkey"),
    _fk("ls", "supplier", "s_suppkey", "lineitem", "l_suppkey"),
))


def _refs(d: Dialect) -> str:
    follow = "lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey)"
    inner = f"SELECT l_orderkey, l_linenumber, l_suppkey, l_quantity, l_shipdate, l_partkey, {follow} AS part_to FROM {d.table('lineitem')}"
    return f"SELECT {d.hash60(*_LINE, 'part_to')} AS tid, l_partkey AS part_from, part_to FROM ({inner}) x WHERE part_to IS NOT NULL AND part_to <> l_partkey"


BIBLIO = Catalog("biblio", {r.name: r for r in (
    _rel("ptype", lambda d: f"SELECT {d.hash60('p_type')} AS tid, p_type AS type_name FROM (SELECT DISTINCT p_type FROM {d.table('part')}) x", ("type_name",), ("part",)),
    _rel("brandline", lambda d: f"SELECT {d.hash60('p_type', 'p_brand')} AS tid, p_type AS b_type, p_brand AS b_brand FROM (SELECT DISTINCT p_type, p_brand FROM {d.table('part')}) x", ("b_brand",), ("part",)),
    PART, LINEITEM, SUPPLIER,
    _rel("part_refs", _refs, (), ("lineitem",)),
)}, (
    _fk("bt", "ptype", "type_name", "brandline", "b_type"),
    _fk("pb", "brandline", "b_type,b_brand", "part", "p_type,p_brand"),
    _fk("lp", "part", "p_partkey", "lineitem", "l_partkey"),
    _fk("ls", "supplier", "s_suppkey", "lineitem", "l_suppkey"),
    _fk("rf", "part", "p_partkey", "part_refs", "part_from"),
    _fk("rt", "part", "p_partkey", "part_refs", "part_to"),
))


def _notes(d: Dialect) -> str:
    size = lambda t, n: f"(SELECT greatest(1, CAST(floor(count(*) / {n}.0) AS BIGINT)) FROM {d.table(t)})"
    return f"SELECT CAST(doc_id AS BIGINT) AS tid, (doc_id * 7) % {size('customer', 10)} AS cust, (doc_id * 13) % {size('part', 20)} AS prod, text FROM {d.table('documents')}"


COMPLAINTS = Catalog("complaints", {r.name: r for r in (
    _rel("notes", _notes, ("text",), ("documents", "customer", "part")),
    CUSTOMER, PART,
)}, (_fk("nc", "customer", "c_custkey", "notes", "cust"), _fk("np", "part", "p_partkey", "notes", "prod")))

CONV = Catalog("conv", {r.name: r for r in (
    _rel("conv", lambda d: f"SELECT DISTINCT CAST(conv_id AS BIGINT) AS tid, conv_id FROM {d.table('conversations')}", (), ("conversations",)),
    _rel("turns", lambda d: f"SELECT CAST(conv_id * 1000 + turn AS BIGINT) AS tid, conv_id AS t_conv, text FROM {d.table('conversations')}", ("text",), ("conversations",)),
)}, (_fk("tc", "conv", "conv_id", "turns", "t_conv"),))

EVENTS = Catalog("events", {r.name: r for r in (
    _plain("customer", "c_custkey", "c_custkey, c_mktsegment", ("c_mktsegment",)),
    _plain("events", "event_id", "user_id, event_type", ("event_type",)),
)}, (_fk("ec", "customer", "c_custkey", "events", "user_id"),))

DOCS = Catalog("docs", {r.name: r for r in (
    _plain("documents", "doc_id", "doc_id, text", ("text",)),
    _rel("labels", lambda d: f"SELECT CAST(doc_id AS BIGINT) AS tid, doc_id AS l_doc, CASE WHEN quality = 1 THEN 'good' ELSE 'poor' END AS verdict FROM {d.table('labels')}", ("verdict",)),
)}, (_fk("ld", "documents", "doc_id", "labels", "l_doc"),))

PRESETS = {c.name: c for c in (TPCH, BIBLIO, COMPLAINTS, CONV, EVENTS, DOCS)}
