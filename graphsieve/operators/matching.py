"""Plans that match parts of a pattern: the cut edge table, join chains, tree reduction, prefix extension."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import Pattern
from ..sources.graphs import LabeledGraph


def m(v: int) -> str:
    return f"m{v}"


def mapping_columns(p: Pattern) -> list[str]:
    return [m(v) for v in range(p.n)]


# Sets of query edges in columns: one long, or for more than 63 edges an array of longs with 63 edges each.
WORD = 63


def words_of(p: Pattern, mask: int) -> list[int]:
    return [mask >> k & ((1 << WORD) - 1) for k in range(0, max(1, p.z), WORD)]


def mask_type(p: Pattern) -> str:
    return "bigint" if p.z <= WORD else "array<bigint>"


def mask_value(p: Pattern, mask: int) -> int | list[int]:
    """What a column of this type holds for a set of edges."""
    words = words_of(p, mask)
    return words[0] if p.z <= WORD else words


def mask_of_value(value: int | list[int]) -> int:
    return value if isinstance(value, int) else sum(w << (WORD * k) for k, w in enumerate(value))


def word(p: Pattern, present: Column, k: int) -> Column:
    return present if p.z <= WORD else F.get(present, k)


def has_edge(p: Pattern, present: Column, e: int) -> Column:
    return word(p, present, e // WORD).bitwiseAND(F.lit(1 << e % WORD)) != 0


def held_edges(p: Pattern, present: Column) -> Column:
    """How many edges a set has."""
    return sum((F.bit_count(word(p, present, k)) for k in range(1, len(words_of(p, 0)))), F.bit_count(word(p, present, 0)))


def union_of(p: Pattern, present: str) -> Column:
    """Aggregate: the union of sets."""
    if p.z <= WORD:
        return F.bit_or(present)
    return F.array(*(F.bit_or(F.get(present, k)) for k in range(len(words_of(p, 0)))))


def reduced_edges(graph: LabeledGraph, cands: DataFrame, p: Pattern) -> DataFrame:
    """(eid, s, d): for each query edge (a, b) the graph edges whose ends are candidates of a and b.

    Everything after this reads only this table. Candidates are joined by id, not broadcast: they grow with the
    graph. The query edges are broadcast.
    """
    spark = graph.edges.sparkSession
    rows = graph.both_ways.where("forward") if p.directed else graph.both_ways
    want = spark.createDataFrame([(e, a, b, x) for e, (a, b, x) in enumerate(p.edges)], "eid int, qa int, qb int, want string")
    a = cands.select(F.col("qv").alias("qa"), F.col("id").alias("src"))
    b = cands.select(F.col("qv").alias("qb"), F.col("id").alias("dst"))
    both = rows.join(a, "src").join(F.broadcast(want), "qa").where(F.col("elabel").eqNullSafe(F.col("want")))
    return both.join(b, ["dst", "qb"]).select("eid", F.col("src").alias("s"), F.col("dst").alias("d"))


def edge_table(red: DataFrame, e: int, s: str, d: str) -> DataFrame:
    return red.where(F.col("eid") == e).select(F.col("s").alias(s), F.col("d").alias(d))


def distinct_from(p: Pattern, v: int, bound: list[int]) -> object:
    """Vertices with equal labels have different images; others cannot coincide."""
    ok = F.lit(True)
    for w in bound:
        if w != v and p.labels[w] == p.labels[v]:
            ok &= F.col(m(v)) != F.col(m(w))
    return ok


def chain_text(p: Pattern, mask: int, rank: list[int], prime: int | None = None, start: str = "{start}", first: str = "{red}") -> tuple[str, dict[int, str], list[str]]:
    """FROM text of all injective matches of the edges of mask, the column of each vertex, and further conditions.

    Each step takes the lowest-ranked edge that reaches a new vertex; edges between bound vertices close at once as
    semi-joins. With prime, the chain begins at that vertex, with the ids of start; without, at the edge of lowest rank, with the
    rows of first. It is one SQL text, so that it is
    analysed once and not join by join.
    """
    left = sorted((e for e in range(p.z) if mask >> e & 1), key=lambda e: rank[e])
    if prime is None:
        e = left.pop(0)
        a, b, _ = p.edges[e]
        at = {a: f"e{e}.s", b: f"e{e}.d"}
        text, ok = f"{first} e{e}", [f"e{e}.eid = {e}"]
        if p.labels[a] == p.labels[b]:
            ok.append(f"e{e}.s <> e{e}.d")
    else:
        at, text, ok = {prime: "st.id"}, f"{start} st", []
        left.sort(key=lambda c: (not (p.edges[c][0] in at and p.edges[c][1] in at), rank[c]))
    while left:
        e = next(e for e in left if p.edges[e][0] in at or p.edges[e][1] in at)
        left.remove(e)
        a, b, _ = p.edges[e]
        if a in at and b in at:
            text += f" LEFT SEMI JOIN {{red}} e{e} ON e{e}.eid = {e} AND e{e}.s = {at[a]} AND e{e}.d = {at[b]}"
            continue
        new, old, here, there = (b, a, "s", "d") if a in at else (a, b, "d", "s")
        apart = "".join(f" AND e{e}.{there} <> {x}" for v, x in at.items() if p.labels[v] == p.labels[new])
        text += f" JOIN {{red}} e{e} ON e{e}.eid = {e} AND e{e}.{here} = {at[old]}{apart}"
        at[new] = f"e{e}.{there}"
        left.sort(key=lambda c: (not (p.edges[c][0] in at and p.edges[c][1] in at), rank[c]))
    return text, at, ok


def join_chain(red: DataFrame, p: Pattern, mask: int, rank: list[int], start: DataFrame | None = None, prime: int | None = None, cands: DataFrame | None = None) -> DataFrame:
    """All injective matches of the edges of mask, over the vertices that these touch; see chain_text. start: a one-column
    table (id) of images of vertex prime."""
    if not mask:
        only = 0 if prime is None else prime
        return (start if start is not None else cands.where(F.col("qv") == only).select("id")).select(F.col("id").alias(m(only)))
    text, at, ok = chain_text(p, mask, rank, prime if start is not None else None)
    cols = ", ".join(f"{at[v]} AS {m(v)}" for v in sorted(at))
    where = f" WHERE {' AND '.join(ok)}" if ok else ""
    tables = {"red": red} | ({"start": start} if start is not None else {})
    return red.sparkSession.sql(f"SELECT {cols} FROM {text}{where}", **tables)


def presence_text(p: Pattern, known: int, at: dict[int, str]) -> tuple[str, str]:
    """Joins that look up the edges not known to exist, and the set of all that do."""
    rest = [e for e in range(p.z) if not known >> e & 1]
    joins = "".join(f" LEFT JOIN {{red}} x{e} ON x{e}.eid = {e} AND x{e}.s = {at[p.edges[e][0]]} AND x{e}.d = {at[p.edges[e][1]]}" for e in rest)
    words = [" | ".join([f"{w}L", *(f"IF(x{e}.eid IS NULL, 0L, {1 << e % WORD}L)" for e in rest if e // WORD == k)]) for k, w in enumerate(words_of(p, known))]
    return joins, words[0] if p.z <= WORD else f"array({', '.join(words)})"


def tree_text(p: Pattern, tree: int, theta: int, rank: list[int], prime: int | None = None, start: str = "{start}", first: str = "{red}") -> str:
    """SELECT of m0.. and present: the matches of a spanning tree under which at most theta query edges are absent.

    A tree's edges are known to exist, so only the others are looked up; what contains the tree is connected, so the
    number of edges decides.
    """
    text, at, ok = chain_text(p, tree, rank, prime, start, first)
    joins, present = presence_text(p, tree, at)
    cols = ", ".join(f"{at[v]} AS {m(v)}" for v in range(p.n))
    where = f" WHERE {' AND '.join(ok)}" if ok else ""
    found = f"SELECT {cols}, {present} AS present FROM {text}{joins}{where}"
    least = p.z - p.effective_theta(theta)
    held = "bit_count(present)" if p.z <= WORD else " + ".join(f"bit_count(present[{k}])" for k in range(len(words_of(p, 0))))
    return found if least <= tree.bit_count() else f"SELECT * FROM ({found}) WHERE {held} >= {least}"


def edge_sizes(red: DataFrame, p: Pattern) -> list[tuple[int, int, int]]:
    """For each query edge how many rows it has, and about how many different vertices at either end: one aggregation."""
    counted = red.groupBy("eid").agg(F.count("*").alias("n"), F.approx_count_distinct("s").alias("s"), F.approx_count_distinct("d").alias("d"))
    found = {r.eid: (r.n, max(1, r.s), max(1, r.d)) for r in counted.collect()}
    return [found.get(e, (0, 1, 1)) for e in range(p.z)]


def closed_plan(p: Pattern, sizes: list[tuple[int, int, int]]) -> tuple[int, list[tuple[int, list[int], bool]]]:
    """The first edge, and for each further vertex (vertex, edges that reach it, whether to join these edges first).

    Expected rows follow from the mean number of neighbours. Of the starts, each followed greedily, the one with the fewest rows on
    its way is taken. Where several edges reach a vertex, one can lead far more rows on than all of them leave; those
    edges are then joined with each other, and the matches with that.
    """
    def side(e: int, v: int) -> int:
        return sizes[e][1 if p.edges[e][0] == v else 2]

    best: tuple[float, int, list[tuple[int, list[int], bool]]] | None = None
    for first in range(p.z):
        bound, rows, steps = set(p.edges[first][:2]), float(sizes[first][0]), []
        cost = rows
        while len(bound) < p.n:
            options = []
            for w in set(range(p.n)) - bound:
                near = [(sizes[e][0] / side(e, v), e) for e, v in p.incident()[w] if v in bound]
                if not near:
                    continue
                near.sort()
                (lead, _), more = near[0], [e for _, e in near[1:]]
                out, joined = rows * lead, float(sizes[near[0][1]][0])
                for e in more:
                    out *= sizes[e][0] / (sizes[e][1] * sizes[e][2])
                    joined *= sizes[e][0] / side(e, w)
                together = bool(more) and joined < rows * lead
                options.append((out + (min(joined, rows * lead) if more else 0), w, [e for _, e in near], together, out))
            step, w, edges, together, rows = min(options)
            cost += step
            steps.append((w, edges, together))
            bound.add(w)
        if best is None or cost < best[0]:
            best = (cost, first, steps)
    return best[1], best[2]


def closed_text(p: Pattern, sizes: list[tuple[int, int, int]]) -> str:
    """SELECT of m0.. and present: all injective matches that lack no edge."""
    first, steps = closed_plan(p, sizes)
    a, b, _ = p.edges[first]
    at, text, ok = {a: f"e{first}.s", b: f"e{first}.d"}, f"{{red}} e{first}", [f"e{first}.eid = {first}"]
    if p.labels[a] == p.labels[b]:
        ok.append(f"e{first}.s <> e{first}.d")
    semi = lambda e: f" LEFT SEMI JOIN {{red}} e{e} ON e{e}.eid = {e} AND e{e}.s = {at[p.edges[e][0]]} AND e{e}.d = {at[p.edges[e][1]]}"
    for e, (x, y, _) in enumerate(p.edges):
        if e != first and {x, y} == {a, b}:
            text += semi(e)
    for w, edges, together in steps:
        far = {e: p.edges[e][0] if p.edges[e][1] == w else p.edges[e][1] for e in edges}
        here = {e: "s" if p.edges[e][0] == far[e] else "d" for e in edges}
        there = {e: "d" if here[e] == "s" else "s" for e in edges}
        apart = lambda new, w=w: "".join(f" AND {new} <> {x}" for v, x in at.items() if p.labels[v] == p.labels[w])
        lead, rest = edges[0], edges[1:]
        if together:
            inner = f"{{red}} r{lead}" + "".join(f" JOIN {{red}} r{e} ON r{e}.eid = {e} AND r{e}.{there[e]} = r{lead}.{there[lead]}" for e in rest)
            cols = ", ".join([f"r{lead}.{there[lead]} AS id", *(f"r{e}.{here[e]} AS h{e}" for e in edges)])
            on = " AND ".join(f"w{w}.h{e} = {at[far[e]]}" for e in edges)
            text += f" JOIN (SELECT {cols} FROM {inner} WHERE r{lead}.eid = {lead}) w{w} ON {on}{apart(f'w{w}.id')}"
            at[w] = f"w{w}.id"
        else:
            text += f" JOIN {{red}} e{lead} ON e{lead}.eid = {lead} AND e{lead}.{here[lead]} = {at[far[lead]]}{apart(f'e{lead}.{there[lead]}')}"
            at[w] = f"e{lead}.{there[lead]}"
            for e in rest:
                text += semi(e)
    words = [f"{x}L" for x in words_of(p, (1 << p.z) - 1)]
    cols = ", ".join(f"{at[v]} AS {m(v)}" for v in range(p.n))
    return f"SELECT {cols}, {words[0] if p.z <= WORD else 'array(' + ', '.join(words) + ')'} AS present FROM {text} WHERE {' AND '.join(ok)}"


def holds_text(p: Pattern, mask: int) -> str:
    """Whether present has all edges of mask."""
    words = ["present"] if p.z <= WORD else [f"present[{k}]" for k in range(len(words_of(p, mask)))]
    return "(" + " AND ".join(f"({x} & {w}L) = {w}L" for x, w in zip(words, words_of(p, mask), strict=True)) + ")"


class TreeMatcher:
    """M(prime, tree): images of the prime vertex for which the tree is matched around them.

    `reduce` works from the leaves to the prime vertex with semi-joins; it keeps vertices that merely have suitable
    neighbours, so it may keep too many but loses none. `enumerate` builds the tree's injective matches.
    """

    def __init__(self, red: DataFrame, cands: DataFrame, p: Pattern, prime: int, rank: list[int], how: str = "reduce") -> None:
        self.red, self.cands, self.p, self.prime, self.rank, self.how = red, cands, p, prime, rank, how

    def children(self, tree: int, v: int, above: int | None) -> list[tuple[int, int]]:
        """The (edge, child) pairs below v, rarest edge first."""
        return sorted(((e, w) for e, w in self.p.incident(tree)[v] if e != above), key=lambda x: self.rank[x[0]])

    def images_sql(self, tree: int, v: int, above: int | None = None) -> str:
        text = "SELECT c.id FROM {cands} c"
        for e, w in self.children(tree, v, above):
            here, there = ("s", "d") if self.p.edges[e][0] == v else ("d", "s")
            below = f"SELECT r.{here} AS id FROM {{red}} r LEFT SEMI JOIN ({self.images_sql(tree, w, e)}) x ON r.{there} = x.id WHERE r.eid = {e}"
            text += f" LEFT SEMI JOIN ({below}) y{e} ON y{e}.id = c.id"
        return f"{text} WHERE c.qv = {v}"

    def images(self, tree: int, v: int, above: int | None = None) -> DataFrame:
        return self.red.sparkSession.sql(self.images_sql(tree, v, above), red=self.red, cands=self.cands)

    def match(self, tree: int) -> DataFrame:
        if self.how == "enumerate":
            return join_chain(self.red, self.p, tree, self.rank).select(F.col(m(self.prime)).alias("id")).distinct()
        return self.images(tree, self.prime)

    def match_all(self, trees: list[int]) -> DataFrame:
        """(number of the tree, id) for several trees in one plan; parts that trees share run once."""
        if self.how == "reduce":
            text = " UNION ALL ".join(f"SELECT {k} AS tree, id FROM ({self.images_sql(t, self.prime)})" for k, t in enumerate(trees))
            return self.red.sparkSession.sql(text, red=self.red, cands=self.cands)
        out = None
        for k, t in enumerate(trees):
            part = self.match(t).select(F.lit(k).alias("tree"), "id")
            out = part if out is None else out.unionByName(part)
        return out


def full_reduce(red: DataFrame, cands: DataFrame, p: Pattern, tree: int, root: int, rank: list[int]) -> DataFrame:
    """(qv, id): candidates left after reducing along a tree from the leaves to the root and back."""
    up = TreeMatcher(red, cands, p, root, rank)
    found = {root: up.images(tree, root)}
    open_ = [(root, None)]
    while open_:
        v, above = open_.pop()
        for e, w in up.children(tree, v, above):
            here, there = ("s", "d") if p.edges[e][0] == v else ("d", "s")
            rows = red.where(F.col("eid") == e).select(F.col(here).alias("near"), F.col(there).alias("id"))
            rows = rows.join(found[v].select(F.col("id").alias("near")), "near", "left_semi")
            found[w] = up.images(tree, w, e).join(rows, "id", "left_semi")
            open_.append((w, e))
    out = None
    for v, df in sorted(found.items()):
        part = df.select(F.lit(v).alias("qv"), "id")
        out = part if out is None else out.unionByName(part)
    return out


def extend_matches(matches: DataFrame, red: DataFrame, p: Pattern, new: list[int]) -> DataFrame:
    """Those matches of a prefix whose further edges exist too."""
    for e in new:
        a, b, _ = p.edges[e]
        matches = matches.join(edge_table(red, e, m(a), m(b)), [m(a), m(b)], "left_semi")
    return matches


def presence(mappings: DataFrame, red: DataFrame, p: Pattern) -> DataFrame:
    """The mappings (m0..) with present: which query edges exist under each of them."""
    joins, present = presence_text(p, 0, {v: f"r.{m(v)}" for v in range(p.n)})
    return red.sparkSession.sql(f"SELECT r.*, {present} AS present FROM {{rows}} r{joins}", rows=mappings, red=red)


def with_distance(found: DataFrame, p: Pattern) -> DataFrame:
    """Add distance: the number of query edges that are absent."""
    return found.withColumn("distance", (F.lit(p.z) - held_edges(p, F.col("present"))).cast("int"))


def keep_near_graphs(found: DataFrame, p: Pattern, theta: int, connected: bool = True) -> DataFrame:
    """Keep mappings whose present edges form a near graph. The near graphs are few and are broadcast."""
    spark = found.sparkSession
    masks = spark.createDataFrame([(mask_value(p, x),) for x in p.near_graphs(theta, connected)], f"present {mask_type(p)}")
    return found.join(F.broadcast(masks), "present", "left_semi").select(*found.columns)
