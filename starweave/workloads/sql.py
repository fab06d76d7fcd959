"""DuckDB SQL for the methods: canonical edges, components by keyed recursion, single steps by windows."""

from __future__ import annotations

XI = "(('0x' || substr(md5({v}::VARCHAR), 1, 8))::BIGINT % {rho})"


def canonical(raw: str) -> str:
    return f"SELECT DISTINCT greatest(src, dst)::BIGINT AS hi, least(src, dst)::BIGINT AS lo FROM ({raw}) WHERE src <> dst"


def components(raw: str) -> str:
    """(node, component): labels sink along edges until none changes; the key keeps one row per node."""
    return f"""
WITH RECURSIVE e AS MATERIALIZED ({canonical(raw)}),
b AS MATERIALIZED (SELECT hi AS u, lo AS v FROM e UNION ALL SELECT lo, hi FROM e),
cc(node, component) USING KEY (node) AS (
  SELECT DISTINCT u, u FROM b
  UNION
  SELECT b.v, min(c.component) FROM cc c JOIN b ON b.u = c.node JOIN recurring.cc r ON r.node = b.v WHERE c.component < r.component GROUP BY b.v)
SELECT node::BIGINT AS node, component::BIGINT AS component FROM cc"""


def step(raw: str, op: str, rho: int, counted: bool = False) -> str:
    """One star step, or the number of edges that it replaces. Leaf tags of the filtered steps are those of edges whose larger
    end has no other neighbour."""
    pa, large = op.startswith("pa_"), "large" in op
    xi = XI.format(v="v", rho=rho) if pa else "0"
    xu = XI.format(v="u", rho=rho) if pa else "0"
    side = "v > u" if large else "v <= u AND v <> gmin"
    filtered = op.endswith("filtered")
    body = f"""
WITH e AS ({canonical(raw)}),
deg AS (SELECT u, count(*) AS n FROM (SELECT hi AS u FROM e UNION ALL SELECT lo FROM e) GROUP BY u),
t AS (SELECT hi, lo, n = 1 AS leaf FROM e JOIN deg ON hi = u),
near AS (SELECT hi AS u, lo AS v, leaf FROM t UNION ALL SELECT lo, hi, leaf FROM t),
closed AS (SELECT * FROM near UNION ALL SELECT DISTINCT u, u, NULL::BOOLEAN FROM near),
part AS (SELECT u, v, {xi} AS pv, {xu} AS pu, leaf FROM closed),
m AS (SELECT *, min(v) OVER (PARTITION BY u, pv) AS loc, min(v) OVER (PARTITION BY u) AS gmin, bool_and(leaf) OVER (PARTITION BY u) AS all_leaf, max(v) OVER (PARTITION BY u) > u AS has_larger FROM part),
r AS (SELECT *, CASE WHEN loc <> v THEN loc ELSE gmin END AS target FROM m WHERE {side})"""
    if counted:
        done = "(u = gmin AND all_leaf)" if filtered else "false"
        moved = f"CASE WHEN {done} THEN u ELSE target END <> u" if large else "v < u"
        return body + f" SELECT count(*)::BIGINT AS modified_edges FROM r WHERE {moved}"
    if not filtered:
        return body + " SELECT DISTINCT v AS hi, target AS lo FROM r"
    if large:
        done = "(u = gmin AND all_leaf)"
        return body + f" SELECT v AS hi, CASE WHEN {done} THEN u ELSE target END AS lo, false AS leaf, max(CASE WHEN {done} THEN 'cc' ELSE 'out' END) AS set_id FROM r GROUP BY 1, 2"
    last = "(v = u AND NOT has_larger)"
    own = f"{XI.format(v='target', rho=rho)} = pu" if pa else "true"
    return body + f""", s AS (SELECT v AS hi, target AS lo, {last} AND NOT ({own}) AS leaf, CASE WHEN {last} AND {own} THEN 'in' ELSE 'out' END AS set_id FROM r)
SELECT hi, lo, bool_or(leaf) AS leaf, max(set_id) AS set_id FROM s GROUP BY hi, lo"""


def split(raw: str, rho: int, threshold: int) -> str:
    """Edges with their links to hubs dealt to copies by MD5."""
    k, to = rho + 1, XI.format(v="hi", rho=rho)
    marked = f"SELECT hi, lo, lo - lo % {k} AS base, hi - hi % {k} = lo - lo % {k} AS own, lo - lo % {k} + {to} + 1 AS copy FROM ({raw})"
    dealt = f"SELECT *, NOT own AND count(*) FILTER (NOT own) OVER (PARTITION BY base) > {threshold} AS spread FROM ({marked})"
    return f"WITH x AS ({dealt}) SELECT hi, CASE WHEN spread THEN copy ELSE lo END AS lo FROM x UNION SELECT copy, base FROM x WHERE spread"


def merged(raw: str, rho: int) -> str:
    """Copies back to their nodes."""
    k = rho + 1
    return f"SELECT DISTINCT greatest(hi // {k}, lo // {k}) AS hi, least(hi // {k}, lo // {k}) AS lo FROM ({raw}) WHERE hi // {k} <> lo // {k}"


def encoded(raw: str, rho: int) -> str:
    return f"SELECT hi * {rho + 1} AS hi, lo * {rho + 1} AS lo FROM ({canonical(raw)})"


def rounds(raw: str, method: str, rho: int, n: int) -> str:
    """The first n rounds, each step a relation of its own: ``s<i>`` are its edges with tags and sets, ``r<i>`` its rows before
    repeats go. Ends in a comma-less WITH clause."""
    copies, filtered = method == "alternating_split", method == "filtered_tau0"
    pa = method != "alternating" and not copies
    xi = lambda x: XI.format(v=x, rho=rho) if pa else "0"
    first = split(encoded(raw, rho), rho, rho) if copies else canonical(raw)
    parts = [f"s0 AS MATERIALIZED (SELECT hi, lo, false AS leaf, 'out' AS set_id FROM ({first}))"]
    for i in range(1, 2 * n + 1):
        large = i % 2 == 1
        side = "v > u" if large else "v <= u AND v <> gmin"
        done = "(u = gmin AND all_leaf)" if filtered else "false"
        stays = f"(u % {rho + 1} <> 0 AND gmin = u - u % {rho + 1})" if copies else done
        last = "(v = u AND NOT has_larger)" if filtered else "false"
        own = f"{xi('target')} = pu"
        parts.append(f"near{i} AS (SELECT hi AS u, lo AS v, leaf FROM s{i - 1} WHERE set_id = 'out' UNION ALL SELECT lo, hi, leaf FROM s{i - 1} WHERE set_id = 'out')")
        parts.append(f"part{i} AS (SELECT u, v, {xi('v')} AS pv, {xi('u')} AS pu, leaf FROM (SELECT * FROM near{i} UNION ALL SELECT DISTINCT u, u, NULL::BOOLEAN FROM near{i}))")
        parts.append(f"m{i} AS (SELECT *, min(v) OVER (PARTITION BY u, pv) AS loc, min(v) OVER (PARTITION BY u) AS gmin, bool_and(leaf) OVER (PARTITION BY u) AS all_leaf, max(v) OVER (PARTITION BY u) > u AS has_larger FROM part{i})")
        parts.append(f"t{i} AS (SELECT *, CASE WHEN loc <> v THEN loc ELSE gmin END AS target FROM m{i} WHERE {side})")
        if large:
            parts.append(f"r{i} AS MATERIALIZED (SELECT v AS hi, CASE WHEN {stays} THEN u ELSE target END AS lo, false AS leaf, CASE WHEN {done} THEN 'cc' ELSE 'out' END AS set_id, CASE WHEN {stays} THEN u ELSE target END <> u AS moved FROM t{i})")
        else:
            parts.append(f"r{i} AS MATERIALIZED (SELECT v AS hi, target AS lo, {last} AND NOT ({own}) AS leaf, CASE WHEN {last} AND {own} THEN 'in' ELSE 'out' END AS set_id, v < u AS moved FROM t{i})")
        one = f"SELECT hi, lo, bool_or(leaf) AS leaf, max(set_id) AS set_id FROM r{i} GROUP BY hi, lo"
        if copies:
            one = f"SELECT hi, lo, false AS leaf, 'out' AS set_id FROM ({split(f'SELECT DISTINCT hi, lo FROM r{i}', rho, rho)})"
        parts.append(f"s{i} AS MATERIALIZED ({one})")
    return "WITH " + ",\n".join(parts)


def round_edges(raw: str, method: str, rho: int, n: int) -> str:
    """Input, output, replaced and put-aside edges of each step of the first n rounds."""
    count = lambda table, kind: f"(SELECT count(*) FROM {table} WHERE set_id = '{kind}')"
    rows = [f"SELECT {(i + 1) // 2}::INT AS round, '{'large' if i % 2 else 'small'}' AS op, {count(f's{i - 1}', 'out')} AS input_edges, {count(f's{i}', 'out')} AS output_edges, "
            f"(SELECT count(*) FROM r{i} WHERE moved) AS modified_edges, {count(f's{i}', 'in')} AS case1_edges, {count(f's{i}', 'cc')} AS case2_edges" for i in range(1, 2 * n + 1)]
    return rounds(raw, method, rho, n) + "\n" + " UNION ALL ".join(rows)


def rounds_needed(raw: str, method: str, rho: int, n: int) -> str:
    """The round in which a method ends, of n at most, and for all but the alternating one the closing round after it: no edge
    was replaced, or none is left after a step."""
    ends = "GROUP BY round HAVING sum(modified_edges) = 0 OR min(output_edges) = 0"
    return f"SELECT '{method}' AS method, (min(round) + {0 if method == 'alternating' else 1})::INT AS rounds FROM (SELECT round FROM ({round_edges(raw, method, rho, n)}) {ends})"


def case2_edges(raw: str, rho: int, n: int) -> str:
    """The edges of finished stars, by the round that puts them aside."""
    return rounds(raw, "filtered_tau0", rho, n) + "\n" + " UNION ALL ".join(f"SELECT {k}::INT AS round, hi, lo FROM s{2 * k - 1} WHERE set_id = 'cc'" for k in range(1, n + 1))


def load_by_round(raw: str, method: str, rho: int, n: int, reducers: int) -> str:
    """Five numbers of the rows that the reducers of the large step get in each of the first n rounds."""
    key = "u::VARCHAR" if method.startswith("alternating") else f"u || ':' || {XI.format(v='v', rho=rho)}"
    five = ", ".join(f"quantile_cont(n_rows, {q})::DOUBLE AS {name}" for name, q in (("min_rows", 0.0), ("q1", 0.25), ("median", 0.5), ("q3", 0.75), ("max_rows", 1.0)))
    rows = [f"SELECT {five}, {k}::INT AS round FROM (SELECT ('0x' || substr(md5({key}), 1, 8))::BIGINT % {reducers} AS reducer, count(*) AS n_rows FROM near{2 * k - 1} GROUP BY 1)" for k in range(1, n + 1)]
    return rounds(raw, method, rho, n) + "\n" + " UNION ALL ".join(rows)
