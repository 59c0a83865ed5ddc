"""Per-vertex neighbourhood index: label, degree, labels one edge away, and labels two edges away.

The last part is a Bloom filter (`n2='bloom'`), a sorted array (`exact`), or a bitmap over the label vocabulary
(`bitmap`). With size classes a filter's length follows its vertex's two-edge paths instead of the graph's mean
degree.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.graphs import LabeledGraph
from . import bloom


MOST_LABELS = 1 << 16


@dataclass(frozen=True)
class Layout:
    """How the two-hop part is stored: kind, bits of size class 0, hash functions, and whether classes are used."""

    n2: str = "bloom"
    bits: int = 0
    hashes: int = 7
    classes: bool = False
    edge_labels: bool = False


@dataclass(frozen=True)
class NeighbourhoodIndex:
    """rows: (id, label, degree, n1, n2 or words, size_class); of a loaded index also label_bucket, by which it is
    stored in buckets folders."""

    rows: DataFrame
    layout: Layout
    buckets: int = 0

    def of_labels(self, labels: set[str]) -> DataFrame:
        """The rows of these labels; of a loaded index only their folders are read."""
        spark = self.rows.sparkSession
        rows = self.rows.where(F.col("label").isin(sorted(labels)))
        if self.buckets:
            found = spark.createDataFrame([(x,) for x in sorted(labels)], "label string").select(bucket_of_label(self.buckets)).distinct().collect()
            rows = rows.where(F.col("label_bucket").isin([r[0] for r in found]))
        return rows

    def save(self, path: str, buckets: int = 16) -> None:
        """Parquet by label bucket, so that a query reads only its labels' folders; the layout goes beside it."""
        spark = self.rows.sparkSession
        self.rows.withColumn("label_bucket", bucket_of_label(buckets)).repartition("label_bucket", F.pmod("id", F.lit(8))).sortWithinPartitions("label", "degree").write.mode("overwrite").partitionBy("label_bucket").parquet(f"{path}/rows")
        spark.createDataFrame([(json.dumps(asdict(self.layout) | {"buckets": buckets}),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/layout")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> NeighbourhoodIndex:
        meta = json.loads(spark.read.text(f"{path}/layout").first()[0])
        buckets = meta.pop("buckets")
        return cls(spark.read.parquet(f"{path}/rows"), Layout(**meta), buckets)

    def persist(self) -> NeighbourhoodIndex:
        return NeighbourhoodIndex(self.rows.persist(), self.layout, self.buckets)

    def logical_bits(self) -> int:
        """Bits of all two-hop filters together."""
        return self.rows.agg(F.sum(F.size("words") * 64)).first()[0] or 0


def bucket_of_label(buckets: int) -> Column:
    return F.pmod(F.xxhash64("label"), F.lit(buckets)).cast("int")


def edge_name(label: Column, elabel: Column) -> Column:
    return F.concat_ws("\u001f", label, elabel)


def one_hop(graph: LabeledGraph, edge_labels: bool = False) -> DataFrame:
    """(id, degree, n1): one aggregation over the edges, joined to the labels of their far ends."""
    far = graph.vertices.select(F.col("id").alias("dst"), F.col("label").alias("far"))
    named = edge_name(F.col("far"), F.col("elabel")) if edge_labels else F.col("far")
    joined = graph.both_ways.join(far, "dst").select(F.col("src").alias("id"), named.alias("far"))
    return joined.groupBy("id").agg(F.count("*").cast("int").alias("degree"), F.sort_array(F.collect_set("far")).alias("n1"))


def two_hop_labels(graph: LabeledGraph) -> DataFrame:
    """(id, label): labels at the ends of simple two-edge paths.

    Each middle vertex counts its neighbours' labels once; an edge then takes its middle's labels as they are, but
    for the vertex's own label, which needs a second holder. So edges meet label counts, not other edges.
    """
    v = graph.vertices
    both = graph.both_ways.select("src", "dst")
    counts = both.join(v.select(F.col("id").alias("dst"), "label"), "dst").groupBy(F.col("src").alias("mid"), "label").agg(F.count("*").alias("n"))
    steps = both.select(F.col("src").alias("id"), F.col("dst").alias("mid")).join(v.select("id", F.col("label").alias("own")), "id")
    return steps.join(counts, "mid").where((F.col("label") != F.col("own")) | (F.col("n") > 1)).select("id", "label").distinct()


def two_hop_labels_by_paths(graph: LabeledGraph) -> DataFrame:
    """The same from the paths themselves: a self-join of the edges (quadratic in the degree)."""
    both = graph.both_ways.select("src", "dst")
    a = both.select(F.col("src").alias("id"), F.col("dst").alias("mid"))
    b = both.select(F.col("src").alias("mid"), F.col("dst").alias("far"))
    ends = a.join(b, "mid").where("id != far").select("id", "far").distinct()
    return ends.join(graph.vertices.select(F.col("id").alias("far"), "label"), "far").select("id", "label").distinct()


def mean_degree(graph: LabeledGraph) -> float:
    n, m = graph.vertices.count(), graph.edges.count()
    return 2 * m / max(1, n)


def class_bits(layout: Layout, size_class: Column) -> Column:
    """Bits of a filter: they double with each size class."""
    return F.call_function("shiftleft", F.lit(layout.bits), size_class) if layout.classes else F.lit(layout.bits)


def build_index(graph: LabeledGraph, n2: str = "bloom", bits: int | None = None, hashes: int = 7, fpr: float = 0.01, classes: bool = False, edge_labels: bool = False) -> NeighbourhoodIndex:
    near = one_hop(graph, edge_labels)
    labels = two_hop_labels(graph)
    if n2 == "none":
        return NeighbourhoodIndex(graph.vertices.join(near, "id"), Layout("none", edge_labels=edge_labels))
    if n2 == "exact":
        far = labels.groupBy("id").agg(F.sort_array(F.collect_set("label")).alias("n2"))
        rows = graph.vertices.join(near, "id").join(far, "id", "left").withColumn("n2", F.coalesce("n2", F.array().cast("array<string>")))
        return NeighbourhoodIndex(rows, Layout("exact", edge_labels=edge_labels))
    if n2 == "bitmap":
        names = [r.label for r in graph.vertices.select("label").distinct().orderBy("label").limit(MOST_LABELS + 1).collect()]
        if len(names) > MOST_LABELS:
            raise ValueError(f"a bitmap holds at most {MOST_LABELS} labels; take a Bloom filter")
        number = graph.vertices.sparkSession.createDataFrame(list(enumerate(names)), "_p int, label string")
        n = (len(names) + 63) // 64
        parts = labels.join(F.broadcast(number), "label").groupBy("id", F.shiftright("_p", 6).alias("_w")).agg(F.bit_or(F.expr("shiftleft(1L, _p & 63)")).alias("_b"))
        far = parts.groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("_w", "_b"))).alias("_m")).select("id", F.expr(f"transform(sequence(0, {n - 1}), w -> coalesce(try_element_at(_m, w), 0L))").alias("words"))
        rows = graph.vertices.join(near, "id").join(far, "id", "left").withColumn("words", F.coalesce("words", F.array_repeat(F.lit(0).cast("long"), n)))
        return NeighbourhoodIndex(rows.withColumn("size_class", F.lit(0)), Layout("bitmap", 64 * n, 1, edge_labels=edge_labels))
    if classes:
        layout = Layout("bloom", 128, hashes, True, edge_labels)
        steps = graph.both_ways.select(F.col("src").alias("id"), F.col("dst")).join(near.select(F.col("id").alias("dst"), "degree"), "dst")
        paths = steps.groupBy("id").agg(F.sum(F.col("degree") - 1).alias("paths"))  # two-edge paths bound the labels
        near = near.join(paths, "id")
        wanted = F.greatest(F.col("paths"), F.lit(1)) * bloom.BITS_PER_ELEMENT
        size_class = F.greatest(F.lit(0), F.ceil(F.log2(wanted / layout.bits))).cast("int")
    else:
        layout = Layout("bloom", bits or bloom.size_for_degree(mean_degree(graph), fpr), hashes, False, edge_labels)
        size_class = F.lit(0)
    near = near.withColumn("size_class", size_class).drop("paths")
    of = class_bits(layout, F.col("size_class"))
    n = F.ceil(of / 64).cast("int")
    sized = labels.join(near.select("id", "size_class"), "id")
    filters = bloom.build(sized, ["id"], of, layout.hashes, n)
    rows = graph.vertices.join(near, "id").join(filters, "id", "left")
    return NeighbourhoodIndex(rows.withColumn("words", F.coalesce("words", F.transform(F.sequence(F.lit(1), n), lambda _: F.lit(0).cast("long")))), layout)


def build_unit_index(graph: LabeledGraph) -> NeighbourhoodIndex:
    """The heuristic's index: label, degree, labels one edge away, nothing more."""
    return NeighbourhoodIndex(graph.vertices.join(one_hop(graph), "id"), Layout("none"))
