"""The same searches as plain SQL text, for engines that keep no state: used as
the oracle of the strategies and by users without Spark."""

from __future__ import annotations

from .catalog import ANSI, Catalog
from .functions.combine import UNIT
from .functions.score import SLOPE
from .plans.networks import Network
from .query import KeywordQuery

TOKENS = "regexp_extract_all(lower(coalesce({}, '')), '[\\p{{L}}\\p{{N}}]+')"


def relation_ctes(catalog: Catalog) -> list[str]:
    return [f"r_{r.name} AS ({r.sql(ANSI)})" for r in catalog.relations.values()]


def score_sql(catalog: Catalog, rel: str, query: KeywordQuery) -> str:
    """tid, score (double), kwmask of a relation's tuples."""
    attrs = catalog.relations[rel].text
    cols = ", ".join([f"length({a}) AS dl_{i}" for i, a in enumerate(attrs)] + [f"len(list_filter({TOKENS.format(a)}, lambda x: x = '{t}')) AS tf_{i}_{j}" for i, a in enumerate(attrs) for j, t in enumerate(query.terms)])
    stats = ", ".join(["CAST(count(*) AS DOUBLE) AS n"] + [f"avg(dl_{i}) AS av_{i}" for i in range(len(attrs))] + [f"CAST(sum(CASE WHEN tf_{i}_{j} > 0 THEN 1 ELSE 0 END) AS DOUBLE) AS df_{i}_{j}" for i in range(len(attrs)) for j in range(query.m)])
    part = lambda i, j: f"CASE WHEN tf_{i}_{j} > 0 THEN (CAST(1 AS DOUBLE) + ln(CAST(1 AS DOUBLE) + ln(CAST(tf_{i}_{j} AS DOUBLE)))) / (CAST({1 - SLOPE!r} AS DOUBLE) + CAST({SLOPE!r} AS DOUBLE) * dl_{i} / av_{i}) * ln((n + CAST(1 AS DOUBLE)) / df_{i}_{j}) ELSE CAST(0 AS DOUBLE) END"
    score = " + ".join(part(i, j) for i in range(len(attrs)) for j in range(query.m))
    mask = " + ".join(f"CASE WHEN {' OR '.join(f'tf_{i}_{j} > 0' for i in range(len(attrs)))} THEN {1 << j} ELSE 0 END" for j in range(query.m))
    return f"SELECT tid, {score} AS score, CAST({mask} AS BIGINT) AS kwmask FROM (SELECT tid, {cols} FROM r_{rel}) f, (SELECT {stats} FROM (SELECT {cols} FROM r_{rel}) g) st"


def set_ctes(catalog: Catalog, rels, query: KeywordQuery) -> list[str]:
    return [f"s_{r} AS (SELECT q.*, CAST(round(score * 1000000) AS BIGINT) AS score_u FROM ({score_sql(catalog, r, query)}) q WHERE kwmask > 0)" for r in rels]


def network_sql(catalog: Catalog, net: Network, query: KeywordQuery, key: str | None = None, full_scope: tuple[str, ...] = ()) -> str:
    """key, size, cn, tids of one network's trees."""
    source, where = [], []
    for i, (rel, mark) in enumerate(net.nodes):
        source.append(f"r_{rel} n{i}")
        if mark:
            source.append(f"s_{rel} q{i}")
            where.append(f"q{i}.tid = n{i}.tid")
            if mark != "*":
                where.append(f"q{i}.kwmask = {mark[1:]}")
    for x in net.links:
        fk = catalog.edge(x.edge)
        where += [f"n{x.a}.{p} = n{x.b}.{c}" for p, c in zip(fk.pk_cols, fk.fk_cols)]
    for i in range(net.size):
        where += [f"n{i}.tid <> n{j}.tid" for j in range(i) if net.nodes[i][0] == net.nodes[j][0]]
    for image in net.automorphisms:
        i = next(p for p in range(net.size) if image[p] != p)
        where.append(f"n{i}.tid < n{image[i]}.tid")
    if query.semantics == "and":
        where.append("(" + " | ".join(f"q{i}.kwmask" for i in net.scored) + f") = {query.full}")
    tids = " || ".join(f"'{r}:' || CAST(n{i}.tid AS VARCHAR) || '|'" for i, (r, _) in enumerate(net.nodes))
    total = " + ".join([f"q{i}.score_u" for i in net.scored] + [f"coalesce((SELECT score_u FROM s_{r} z WHERE z.tid = n{i}.tid), 0)" for i, (r, m) in enumerate(net.nodes) if not m and r in full_scope])
    key = key or f"({total}) * {UNIT // net.size}"
    tree = ""
    if query.m > 2:  # what makes a tree one: its tuples and key edges
        at = lambda i: f"'{net.nodes[i][0]}:' || CAST(n{i}.tid AS VARCHAR)"
        parts = [f"{at(x.a)} || '<{x.edge}<' || {at(x.b)}" for x in net.links] or [at(0)]
        tree = f", array_to_string(list_sort([{', '.join(parts)}]), ';') AS tree"
    return f"SELECT CAST({key} AS BIGINT) AS key, {net.size} AS size, '{net.canon}' AS cn, {tids} AS tids{tree} FROM {', '.join(source)}" + (f" WHERE {' AND '.join(where)}" if where else "")


def trees_sql(catalog: Catalog, nets: list[Network], rels, query: KeywordQuery, body: str, **options) -> str:
    """``body`` over trees(key, size, cn, tids) of all networks."""
    union = " UNION ALL ".join(network_sql(catalog, n, query, **options) for n in nets)
    return "WITH " + ", ".join([*relation_ctes(catalog), *set_ctes(catalog, rels, query), f"trees AS ({union})"]) + " " + body


RANKED = "SELECT CAST(row_number() OVER (ORDER BY key DESC, size, cn, tids) AS INTEGER) AS rank, CAST(key // {unit} AS DOUBLE) / CAST(1000000 AS DOUBLE) AS score, size, cn, tids FROM ({source}) z"


def topk_sql(catalog: Catalog, nets: list[Network], rels, query: KeywordQuery, skip: int = 0, **options) -> str:
    source = "SELECT * FROM trees"
    if query.m > 2:
        source = "SELECT arg_min(key, (-key, size, cn, tids)) AS key, arg_min(size, (-key, size, cn, tids)) AS size, arg_min(cn, (-key, size, cn, tids)) AS cn, arg_min(tids, (-key, size, cn, tids)) AS tids FROM trees GROUP BY tree"
    body = f"SELECT * FROM ({RANKED.format(unit=UNIT, source=source)}) w WHERE rank > {skip} AND rank <= {skip + query.k}"
    return trees_sql(catalog, nets, rels, query, body, **options)
