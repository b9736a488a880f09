"""DuckDB SQL of the graph and of hop matching, from which the oracles are put together."""

from __future__ import annotations

from graphdigest.functions.patterns import Pattern
from graphdigest.sources.graphs import CODES, SHIFT


def _id(kind: str, key: str) -> str:
    return f"{CODES[kind]}::BIGINT * {SHIFT} + {key}"


def commerce(granularity: str = "category", closure: bool = False) -> str:
    """CTEs v(vid, label, uri) and e(src, elabel, dst)."""
    cat = granularity != "type"
    node = lambda table, kind, key, column=None: f"SELECT {_id(kind, key)} vid, '{kind}" + (f":' || {column}" if column and cat else "'") + f" AS label, '{kind}/' || {key} uri FROM {table}"
    edge = lambda rows, k1, a, label, k2, b: f"SELECT {_id(k1, a)} src, '{label}' elabel, {_id(k2, b)} dst FROM {rows}"
    nodes = [node("region", "Region", "r_regionkey", "r_name"), node("nation", "Nation", "n_nationkey"), node("customer", "Customer", "c_custkey", "c_mktsegment"), node("supplier", "Supplier", "s_suppkey"), node("part", "Part", "p_partkey", "p_type"), node("orders", "Order", "o_orderkey", "o_orderstatus")]
    edges = [edge("customer", "Customer", "c_custkey", "located_in", "Nation", "c_nationkey"), edge("supplier", "Supplier", "s_suppkey", "based_in", "Nation", "s_nationkey"), edge("nation", "Nation", "n_nationkey", "part_of", "Region", "n_regionkey"), edge("orders", "Customer", "o_custkey", "placed", "Order", "o_orderkey"), edge("lineitem", "Order", "l_orderkey", "contains", "Part", "l_partkey"), edge("lineitem", "Order", "l_orderkey", "filled_by", "Supplier", "l_suppkey"), edge("lineitem", "Supplier", "l_suppkey", "supplies", "Part", "l_partkey")]
    if closure:
        both = "lineitem JOIN orders ON l_orderkey = o_orderkey"
        edges += [edge(both, "Customer", "o_custkey", "bought", "Part", "l_partkey"), edge(both, "Customer", "o_custkey", "buys_from", "Supplier", "l_suppkey")]
    return f"v AS MATERIALIZED ({' UNION ALL '.join(nodes)}), e AS MATERIALIZED ({' UNION '.join(edges)})"


def _round(p: Pattern, prefix: str, i: int, before: str, sides: tuple[bool, ...]) -> list[str]:
    """CTEs prefix_i_u: members of before_u whose edges on the given sides (True: outgoing) end in before's members."""
    out = []
    for u in range(len(p.nodes)):
        tests = []
        for a, e, b in p.edges:
            if True in sides and a == u:
                tests.append(f"x.vid IN (SELECT src FROM e WHERE elabel = '{e}' AND dst IN (SELECT vid FROM {before}_{b}))")
            if False in sides and b == u:
                tests.append(f"x.vid IN (SELECT dst FROM e WHERE elabel = '{e}' AND src IN (SELECT vid FROM {before}_{a}))")
        out.append(f"{prefix}{i}_{u} AS MATERIALIZED (SELECT vid FROM {before}_{u} x" + (f" WHERE {' AND '.join(tests)}" if tests else "") + ")")
    return out


def matches(p: Pattern, d: int, semantics: str = "independent", name: str = "m", accepted: dict[str, list[str]] | None = None) -> str:
    """CTEs that end in <name>(u, vid)."""
    n, out = name, []
    for u, label in enumerate(p.nodes):
        labels = (accepted or {}).get(label, [] if accepted else [label]) if accepted else [label]
        quoted = ", ".join(f"'{x}'" for x in labels) or "NULL"
        out.append(f"{n}s0_{u} AS MATERIALIZED (SELECT vid FROM v WHERE label IN ({quoted}))")
    if semantics in ("coupled", "fixpoint"):
        for i in range(1, d + 1):
            out += _round(p, f"{n}s", i, f"{n}s{i - 1}", (True, False))
        last = [f"SELECT {u} u, vid FROM {n}s{d}_{u}" for u in range(len(p.nodes))]
    else:
        before = f"{n}s0"
        for i in range(1, d + 1):
            out += _round(p, f"{n}d", i, before, (True,))
            before = f"{n}d{i}"
        down, before = before, (before if semantics == "sequential" else f"{n}s0")
        for i in range(1, d + 1):
            out += _round(p, f"{n}p", i, before, (False,))
            before = f"{n}p{i}"
        last = [f"SELECT {u} u, vid FROM {before}_{u}" + ("" if semantics == "sequential" else f" WHERE vid IN (SELECT vid FROM {down}_{u})") for u in range(len(p.nodes))]
    out.append(f"{n} AS MATERIALIZED ({' UNION ALL '.join(last)})")
    return ", ".join(out)


def base(p: Pattern, m: str = "m", name: str = "b") -> str:
    """CTEs <name>n(vid) and <name>e(src, elabel, dst) of a match CTE."""
    spans = " UNION ".join(f"SELECT src, elabel, dst FROM e WHERE elabel = '{x}' AND src IN (SELECT vid FROM {m} WHERE u = {a}) AND dst IN (SELECT vid FROM {m} WHERE u = {c})" for a, x, c in p.edges) or "SELECT src, elabel, dst FROM e WHERE false"
    return f"{name}n AS MATERIALIZED (SELECT DISTINCT vid FROM {m}), {name}e AS MATERIALIZED ({spans})"


def embeddings(p: Pattern, name: str = "q") -> str:
    """CTEs that end in <name>(m_0, ...), all injective embeddings: one edge is joined at a time, closing edges first."""
    left, bound, order = list(p.edges), set(), []
    while left:
        x = min(left, key=lambda x: (not ({x[0], x[2]} <= bound), bool(bound) and not ({x[0], x[2]} & bound), left.index(x)))
        order.append(x)
        bound |= {x[0], x[2]}
        left.remove(x)
    out, have = [], []
    for i, (a, x, b) in enumerate(order):
        out.append(f"{name}x{i} AS MATERIALIZED (SELECT src, dst FROM e JOIN v a ON src = a.vid JOIN v b ON dst = b.vid WHERE elabel = '{x}' AND a.label = '{p.nodes[a]}' AND b.label = '{p.nodes[b]}')")
        new = [u for u in dict.fromkeys((a, b)) if u not in have]
        side = {a: "src", b: "dst"}
        columns = ", ".join([f"m_{u}" for u in have] + [f"{side[u]} m_{u}" for u in new])
        if i == 0:
            out.append(f"{name}s0 AS MATERIALIZED (SELECT {columns} FROM {name}x0 WHERE src {'=' if a == b else '<>'} dst)")
        else:
            on = [f"m_{u} = {side[u]}" for u in (a, b) if u in have]
            apart = [f"m_{w} <> {side[u]}" for u in new for w in have if p.nodes[u] == p.nodes[w]]
            out.append(f"{name}s{i} AS MATERIALIZED (SELECT {columns} FROM {name}s{i - 1} JOIN {name}x{i} ON {' AND '.join(on + apart)})")
        have += new
    return ", ".join([*out, f"{name} AS (SELECT {', '.join(f'm_{u}' for u in range(len(p.nodes)))} FROM {name}s{len(order) - 1})"])
