"""The labelled graph as two DataFrames, and the graphs that the given tables hold."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .similarity import cosine_pairs

VERTEX_DDL = "id BIGINT, label STRING"
EDGE_DDL = "src BIGINT, dst BIGINT, elabel STRING"


@dataclass(frozen=True)
class LabeledGraph:
    """vertices (id, label) and edges (src, dst, elabel[, weight]); an undirected edge is stored once, src < dst."""

    vertices: DataFrame
    edges: DataFrame
    directed: bool = False

    @classmethod
    def of(cls, vertices: DataFrame, edges: DataFrame, directed: bool = False) -> LabeledGraph:
        """Bring tables into form: canonical direction, no self-loops, no repeated edges. Edges between the same vertices
        with different labels are different edges; of several weights of one edge the smallest stays."""
        if "elabel" not in edges.columns:
            edges = edges.withColumn("elabel", F.lit(None).cast("string"))
        extra = ["weight"] if "weight" in edges.columns else []
        ends = edges.where("src != dst")
        if not directed:
            ends = ends.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "elabel", *extra)
        least = [F.min(c).alias(c) for c in extra]
        rows = ends.groupBy("src", "dst", "elabel").agg(*least) if least else ends.select("src", "dst", "elabel").distinct()
        return cls(vertices.select("id", "label"), rows, directed)

    @cached_property
    def both_ways(self) -> DataFrame:
        """Every edge from each of its ends: (src, dst, elabel, forward)."""
        e = self.edges.select("src", "dst", "elabel")
        back = e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "elabel")
        return e.withColumn("forward", F.lit(True)).unionByName(back.withColumn("forward", F.lit(False)))

    def without_edge_labels(self) -> LabeledGraph:
        return LabeledGraph(self.vertices, self.edges.withColumn("elabel", F.lit(None).cast("string")), self.directed)

    def materialized(self) -> LabeledGraph:
        """The graph with both tables kept in executor memory or on disk, so that building it happens once."""
        return LabeledGraph(self.vertices.persist(), self.edges.persist(), self.directed)

    def validate(self) -> dict[str, int]:
        """Counts of violations: null or repeated ids, null labels, dangling ends, self-loops, wrong direction."""
        v, e = self.vertices, self.edges
        ids = v.select(F.col("id").alias("end")).distinct()
        ends = e.select(F.explode(F.array("src", "dst")).alias("end"))
        return {
            "null_ids": v.where("id is null").count(),
            "null_labels": v.where("label is null").count(),
            "repeated_ids": v.groupBy("id").count().where("count > 1").count(),
            "dangling": ends.join(ids, "end", "left_anti").count(),
            "loops": e.where("src = dst").count(),
            "misdirected": 0 if self.directed else e.where("src > dst").count(),
        }


def graph_stats(g: LabeledGraph) -> DataFrame:
    """One row: vertices, edges, labels, largest degree, and twice the edges over the vertices in thousandths."""
    degrees = g.both_ways.groupBy("src").agg(F.count("*").alias("degree"))
    v = g.vertices.agg(F.count("*").alias("vertices"), F.countDistinct("label").alias("labels"))
    e = degrees.agg(F.sum("degree").alias("ends"), F.max("degree").alias("max_degree"))
    both = v.crossJoin(e)  # one row each
    mean = F.floor(F.col("ends") * 1000 / F.col("vertices"))
    return both.select("vertices", (F.col("ends") / 2).cast("long").alias("edges"), "labels", "max_degree", mean.cast("long").alias("mean_degree_thousandths"))


PART_LABELS = {
    "type": lambda: F.col("p_type"),
    "brand": lambda: F.col("p_brand"),
    "brand_type": lambda: F.concat_ws("/", "p_brand", "p_type"),
}


def part_label(kind: str) -> Column:
    """type, brand, brand_type, brand_size, or brand_size<k> for brand and size modulo k."""
    if kind in PART_LABELS:
        return PART_LABELS[kind]()
    size = F.col("p_size").cast("long")
    k = kind.removeprefix("brand_size")
    return F.concat_ws("/", "p_brand", ((size % int(k)) if k else size).cast("string"))


def copart_graph(spark: SparkSession, sf_dir: str, qmin: int = 38, nmax: int | None = None, label: str = "brand") -> LabeledGraph:
    """Parts that were ordered together, both in quantities of at least qmin; with nmax, only part keys below it."""
    below = lambda c: F.lit(True) if nmax is None else F.col(c) < nmax
    lines = spark.read.parquet(f"{sf_dir}/lineitem.parquet").where((F.col("l_quantity") >= qmin) & below("l_partkey"))
    lines = lines.select(F.col("l_orderkey").alias("o"), F.col("l_partkey").cast("long").alias("p")).distinct()
    pairs = lines.select("o", F.col("p").alias("src")).join(lines.select("o", F.col("p").alias("dst")), "o").where("src < dst")
    edges = pairs.select("src", "dst").distinct().withColumn("elabel", F.lit(None).cast("string"))
    parts = spark.read.parquet(f"{sf_dir}/part.parquet").where(below("p_partkey"))
    ends = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    vertices = parts.select(F.col("p_partkey").cast("long").alias("id"), part_label(label).alias("label")).join(ends, "id", "left_semi")
    return LabeledGraph(vertices, edges)


def noisy(g: LabeledGraph, percent: int) -> LabeledGraph:
    """Drop about percent of the edges, picked by a hash of their ends that any engine can compute."""
    kept = g.edges.where((F.col("src") * 7919 + F.col("dst") * 104729) % 1000 >= 10 * percent)
    return LabeledGraph(g.vertices, kept, g.directed)


def simnet_graph(spark: SparkSession, sf_dir: str, least: float = 0.3, planes: int = 0, tables: int = 1) -> LabeledGraph:
    """Vectors whose cosine is at least `least`; weight is the cosine.

    With planes = 0 every pair is compared, block against block. With planes > 0 only pairs that
    fall on the same sides of that many random planes in one of `tables` rounds are, which scales but can miss pairs.
    """
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding", F.col("label").cast("string").alias("label"))
    norm = F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")))
    unit = rows.withColumn("norm", norm).where("norm > 0").select("vec_id", "label", F.transform("embedding", lambda x: x.cast("double") / F.col("norm")).alias("u"))
    if planes:
        side = lambda t, k: F.aggregate(F.transform("u", lambda x, i: x * (F.pmod(F.xxhash64(i, F.lit(t * planes + k)), F.lit(2001)) - 1000)), F.lit(0.0), lambda s, x: s + x) > 0
        keys = F.array(*(F.concat_ws("", F.lit(f"{t}:"), *(F.when(side(t, k), "1").otherwise("0") for k in range(planes))) for t in range(tables)))
        keyed = unit.withColumn("key", F.explode(keys))
        other = keyed.select("key", F.col("vec_id").alias("dst"), F.col("u").alias("w"))
        dot = F.aggregate(F.zip_with("u", "w", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
        pairs = keyed.select("key", F.col("vec_id").alias("src"), "u").join(other, "key").where("src < dst").withColumn("weight", dot).where(F.col("weight") >= least)
    else:
        pairs = cosine_pairs(rows, least)
    edges = pairs.groupBy("src", "dst").agg(F.first("weight").alias("weight")).withColumn("elabel", F.lit(None).cast("string"))
    ends = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    return LabeledGraph(unit.select(F.col("vec_id").alias("id"), "label").join(ends, "id", "left_semi"), edges.select("src", "dst", "elabel", "weight"))


def coactive_graph(spark: SparkSession, sf_dir: str, seconds: int = 30, between: set[tuple[str, str]] | None = None, kinds: set[str] | None = None) -> LabeledGraph:
    """Users active within so many seconds of each other; the edge label is the first pair of their event types.

    A range join without a nested loop: events meet in the bucket of their time and in the one before. between: only edges
    that join vertices of these labels, in either direction; kinds: only edges of these labels. A pattern's matches
    are the same on what its own labels leave.
    """
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("user_id").cast("long").alias("u"), F.unix_micros(F.col("ts").cast("timestamp")).alias("t"), F.col("event_type").alias("k"))
    label = lambda u: (F.col(u) % 10).cast("string")
    width = seconds * 1_000_000
    e = e.withColumn("b", F.floor(F.col("t") / width).cast("long"))
    meet = F.lit(True)
    if between is not None:
        e = e.where(label("u").isin(*{x for pair in between for x in pair}))
        meet = F.struct(label("u").alias("x"), label("u2").alias("y")).isin(*(F.struct(F.lit(x).alias("x"), F.lit(y).alias("y")) for x, y in {*between, *((y, x) for x, y in between)}))
    near = e.select(F.explode(F.array(F.col("b") - 1, F.col("b"), F.col("b") + 1)).alias("b"), F.col("u").alias("u2"), F.col("t").alias("t2"), F.col("k").alias("k2"))
    pairs = e.join(near, "b").where((F.col("u") < F.col("u2")) & (F.abs(F.col("t") - F.col("t2")) <= width) & meet)
    names = F.concat_ws("+", F.least("k", "k2"), F.greatest("k", "k2"))
    edges = pairs.groupBy(F.col("u").alias("src"), F.col("u2").alias("dst")).agg(F.min(names).alias("elabel"))
    if kinds is not None:
        edges = edges.where(F.col("elabel").isin(*kinds))
    ends = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    return LabeledGraph(ends.select("id", label("id").alias("label")), edges)


def fk_graph(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """Rows as vertices, labelled by table, and foreign keys as directed, labelled edges; lineitem rows become edges.

    A vertex id is the key times 8 plus the number of its table.
    """
    names = ["region", "nation", "customer", "supplier", "part", "orders"]
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    vid = lambda c, t: (F.col(c).cast("long") * 8 + names.index(t))
    keys = {"region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey"}
    vertices, edges = None, None
    for t in names:
        v = read(t).select(vid(keys[t], t).alias("id"), F.lit(t).alias("label"))
        vertices = v if vertices is None else vertices.unionByName(v)
    links = [
        ("nation", "n_nationkey", "nation", "n_regionkey", "region", "in_region"),
        ("customer", "c_custkey", "customer", "c_nationkey", "nation", "in_nation"),
        ("supplier", "s_suppkey", "supplier", "s_nationkey", "nation", "in_nation"),
        ("orders", "o_orderkey", "orders", "o_custkey", "customer", "of_customer"),
        ("lineitem", "l_orderkey", "orders", "l_partkey", "part", "holds"),
        ("lineitem", "l_partkey", "part", "l_suppkey", "supplier", "supplied_by"),
    ]
    for table, a, ta, b, tb, name in links:
        e = read(table).select(vid(a, ta).alias("src"), vid(b, tb).alias("dst"), F.lit(name).alias("elabel"))
        edges = e if edges is None else edges.unionByName(e)
    return LabeledGraph(vertices, edges.distinct(), directed=True)


def doc_graph(spark: SparkSession, sf_dir: str, least: int = 40) -> LabeledGraph:
    """Documents that share a trimmed lower-case line of at least `least` characters, however many share it.

    Each holder of a line is linked to its holder of the smallest id, so documents that share lines are connected and
    edges number as many as the lines' occurrences at most.
    """
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "lang", "text")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.lower(F.trim("line")).alias("line"))
    lines = lines.where(F.length("line") >= least).select("doc_id", F.xxhash64("line").alias("h"), F.xxhash64(F.lit(1), "line").alias("h2"))
    first = lines.groupBy("h", "h2").agg(F.min("doc_id").alias("src"))
    edges = lines.join(first, ["h", "h2"]).where("src < doc_id").select("src", F.col("doc_id").alias("dst")).distinct().withColumn("elabel", F.lit(None).cast("string"))
    ends = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    return LabeledGraph(docs.select(F.col("doc_id").alias("id"), F.col("lang").alias("label")).join(ends, "id", "left_semi"), edges)


def dialog_graph(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """Turns of conversations as directed paths, labelled by role; a turn's id is conversation * 1000 + turn."""
    c = spark.read.parquet(f"{sf_dir}/conversations.parquet").select((F.col("conv_id") * 1000 + F.col("turn")).alias("id"), F.col("role").alias("label"))
    nxt = c.select((F.col("id") - 1).alias("src"), F.col("id").alias("dst"))
    edges = nxt.join(c.select(F.col("id").alias("src")), "src", "left_semi").withColumn("elabel", F.lit(None).cast("string"))
    return LabeledGraph(c, edges.select("src", "dst", "elabel"), directed=True)


def random_graph(spark: SparkSession, n: int, degree: int, labels: int, seed: int = 1) -> LabeledGraph:
    """n vertices and about n * degree / 2 random edges, from arithmetic that any engine can repeat."""
    mix = lambda x, a, m: F.pmod((x * F.lit(a) + F.lit(seed * 7919)) * F.lit(69069) + F.lit(12345), F.lit(m))
    vertices = spark.range(n).select("id", F.concat(F.lit("L"), (mix(F.col("id"), 40503, 1_000_003) % labels).cast("string")).alias("label"))
    rows = spark.range(n * degree // 2)
    ends = rows.select((mix(F.col("id"), 48271, 2_147_483_647) % n).alias("src"), (mix(F.col("id"), 65539, 2_147_483_629) % n).alias("dst"))
    return LabeledGraph.of(vertices, ends)
