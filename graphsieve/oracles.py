"""DuckDB SQL that states results independently of the engine: plain joins over the given tables."""

from __future__ import annotations

from .plans.pattern import Pattern

LABELS = {"type": "p_type", "brand": "p_brand", "brand_size10": "p_brand || '/' || CAST(p_size % 10 AS VARCHAR)"}


def graph(label: str = "type", qmin: int = 38, nmax: int | None = None, keep: str = "TRUE") -> str:
    """e (src < dst), s (both ways), v (id, label) of the co-ordered parts; keep restricts the edges."""
    return f"""
        WITH l AS (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem WHERE l_quantity >= {qmin}{"" if nmax is None else f" AND l_partkey < {nmax}"}),
        e AS (SELECT DISTINCT a.p AS src, b.p AS dst FROM l a JOIN l b ON a.o = b.o AND a.p < b.p),
        k AS (SELECT src, dst FROM e WHERE {keep}),
        s AS (SELECT src, dst FROM k UNION ALL SELECT dst, src FROM k),
        v AS (SELECT p_partkey AS id, {LABELS[label]} AS label FROM part WHERE p_partkey IN (SELECT src FROM e UNION SELECT dst FROM e))"""


INDEX = """,
        n1 AS (SELECT s.src AS id, COUNT(*) AS degree, list_sort(list_distinct(list(v.label))) AS n1 FROM s JOIN v ON v.id = s.dst GROUP BY 1),
        w AS (SELECT DISTINCT a.src AS id, v.label FROM s a JOIN s b ON a.dst = b.src AND a.src <> b.dst JOIN v ON v.id = b.dst),
        n2 AS (SELECT id, list_sort(list(label)) AS n2 FROM w GROUP BY 1),
        ix AS (SELECT v.id, v.label, n1.degree, n1.n1, COALESCE(n2.n2, []) AS n2 FROM v JOIN n1 USING (id) LEFT JOIN n2 USING (id))"""


def quoted(xs: object) -> str:
    return "CAST([" + ", ".join(f"'{x}'" for x in sorted(xs)) + "] AS VARCHAR[])"


def candidates(p: Pattern, theta: int, mode: str) -> str:
    """(qv, id) rows from ix."""
    parts = []
    for v, degree, one, two in p.profiles(theta, mode):
        parts.append(f"SELECT CAST({v} AS INTEGER) AS qv, id FROM ix WHERE label = '{p.labels[v]}' AND degree >= {degree} AND list_has_all(n1, {quoted(one)}) AND list_has_all(n2, {quoted(two)})")
    return " UNION ".join(parts)


def branch(p: Pattern, mask: int, edges: str = "s") -> str:
    """SELECT of the mappings that have all edges of mask; joins in an order that keeps every step connected."""
    bound, order, left = {0}, [0], {v for v in range(p.n) if v}
    near = p.incident(mask)
    while left:
        nxt = min((w for v in bound for _, w in near[v] if w in left), default=min(left))
        bound.add(nxt)
        left.discard(nxt)
        order.append(nxt)
    text, seen = f"v v{order[0]}", [order[0]]
    conditions = [f"v{order[0]}.label = '{p.labels[order[0]]}'"]
    for v in order[1:]:
        links, extra = [], []
        for e, (a, b, x) in enumerate(p.edges):
            if mask >> e & 1 and ((a == v and b in seen) or (b == v and a in seen)):
                text += f" JOIN {edges} e{e} ON " + (f"e{e}.src = v{a}.id" if a in seen else f"e{e}.dst = v{b}.id")
                if x is not None:
                    conditions.append(f"e{e}.elabel = '{x}'")
                links.append(f"v{v}.id = e{e}." + ("dst" if a in seen else "src"))
        extra = [f"v{v}.label = '{p.labels[v]}'", *(f"v{v}.id <> v{u}.id" for u in seen if p.labels[u] == p.labels[v])]
        text += f" JOIN v v{v} ON " + " AND ".join([*links, *extra])
        seen.append(v)
    cols = ", ".join(f"v{v}.id AS m{v}" for v in range(p.n))
    return f"SELECT {cols} FROM {text} WHERE " + " AND ".join(conditions)


def mappings(p: Pattern, theta: int, edges: str = "s", connected: bool = True) -> str:
    """`, maps AS (...), dist AS (m0.., p0.., distance)`: all mappings, and which query edges exist under them."""
    gone = p.effective_theta(theta) if connected else min(theta, p.z)
    masks = [x for x in p.near_graphs(theta, connected) if p.z - x.bit_count() == gone]
    union = " UNION ".join(branch(p, x, edges) for x in masks)
    held = []
    for e, (a, b, x) in enumerate(p.edges):
        named = f" AND y.elabel = '{x}'" if x is not None else ""
        held.append(f"CAST(EXISTS (SELECT 1 FROM {edges} y WHERE y.src = maps.m{a} AND y.dst = maps.m{b}{named}) AS INTEGER) AS p{e}")
    total = " + ".join(f"p{e}" for e in range(p.z))
    return f""", maps AS ({union}), marked AS (SELECT *, {", ".join(held)} FROM maps), dist AS (SELECT *, CAST({p.z} - ({total}) AS INTEGER) AS distance FROM marked)"""


def columns(p: Pattern) -> str:
    return ", ".join(f"m{v}" for v in range(p.n))


def mapping_query(p: Pattern, theta: int, label: str = "type", **options: object) -> str:
    return graph(label, **options) + mappings(p, theta) + f" SELECT {columns(p)}, distance FROM dist"


def occurrence_query(p: Pattern, theta: int, label: str = "type") -> str:
    names = ", ".join(f"CASE WHEN p{e} = 1 THEN CAST(LEAST(m{a}, m{b}) AS VARCHAR) || '-' || CAST(GREATEST(m{a}, m{b}) AS VARCHAR) END" for e, (a, b, _) in enumerate(p.edges))
    return graph(label) + mappings(p, theta) + f", named AS (SELECT array_to_string(list_sort([x FOR x IN [{names}] IF x IS NOT NULL]), ',') AS edges, distance FROM dist) SELECT edges, MIN(distance) AS distance FROM named GROUP BY 1"


def pair_query(p: Pattern, theta: int, label: str = "type") -> str:
    parts = []
    for x in p.near_graphs(theta):
        inside = [e for e in range(p.z) if x >> e & 1]
        parts.append(f"SELECT '{','.join(map(str, inside))}' AS near_graph, {columns(p)} FROM dist WHERE " + " AND ".join(f"p{e} = 1" for e in inside))
    return graph(label) + mappings(p, theta) + " " + " UNION ALL ".join(parts)
