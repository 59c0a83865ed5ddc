"""Graphs that arrive as streams of events or edges."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..lineage import cut
from ..operators.engine import match_new_edges
from ..operators.index import NeighbourhoodIndex, build_index
from ..operators.matching import has_edge
from ..plans.pattern import Pattern
from ..sources.graphs import EDGE_DDL, LabeledGraph


def edge_stream(spark: SparkSession, path: str, fmt: str = "parquet", files_per_trigger: int = 1) -> DataFrame:
    """Edges as their files arrive in a folder."""
    return spark.readStream.format(fmt).schema(EDGE_DDL).option("maxFilesPerTrigger", files_per_trigger).load(path)


def windowed_counts(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Events and distinct-user estimates per window and type; tumbling, or sliding if slide is given."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    grouped = events.withWatermark("ts", late).groupBy(window.alias("w"), "event_type")
    return grouped.agg(F.count("*").alias("n"), F.approx_count_distinct("user_id").alias("users")).select(F.col("w.start").alias("start"), "event_type", "n", "users")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """Sessions per user: stretches without a pause of more than gap."""
    w = F.session_window("ts", gap)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def coactive_stream(events: DataFrame, width: str = "30 seconds", late: str = "10 minutes") -> DataFrame:
    """Pairs of users active in the same window of time, once per window.

    Users of a window are gathered before they are paired, so the pairs of one window leave from one row; windows
    are short by design, and the number of users in one bounds the pairs.
    """
    users = events.withWatermark("ts", late).groupBy(F.window("ts", width).alias("w")).agg(F.sort_array(F.collect_set("user_id")).alias("users"))
    ends = users.select("w", F.explode("users").alias("src"), "users").select("w", "src", F.explode(F.filter("users", lambda u: u > F.col("src"))).alias("dst"))
    return ends.select(F.col("w.start").alias("start"), "src", "dst")


def fresh_edges(edges: DataFrame, ts: str = "ts", late: str = "10 minutes") -> DataFrame:
    """An edge stream with ts, without repetitions inside the time that late rows may take."""
    return edges.withWatermark(ts, late).dropDuplicatesWithinWatermark(["src", "dst"])


def touched(graph: LabeledGraph, new: DataFrame) -> DataFrame:
    """(id): vertices whose index rows new edges can change: their ends, the ends' neighbours (new edges included)."""
    ends = new.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    near = graph.both_ways.join(ends.select(F.col("id").alias("src")), "src", "left_semi").select(F.col("dst").alias("id"))
    return ends.unionByName(near).distinct()


def updated_index(index: NeighbourhoodIndex, graph: LabeledGraph, new: DataFrame) -> tuple[NeighbourhoodIndex, LabeledGraph]:
    """The index after new edges: rows of touched vertices are rebuilt with the same layout, others are kept.

    Deletions are served the same way, by rebuilding: a filter cannot forget.
    """
    rows = graph.edges.unionByName(new.select("src", "dst", "elabel"), allowMissingColumns=True)
    grown = LabeledGraph.of(graph.vertices, rows, graph.directed)
    changed = touched(grown, new)
    reach = grown.both_ways.join(changed.select(F.col("id").alias("src")), "src", "left_semi").select(F.col("dst").alias("id")).unionByName(changed).distinct()
    local = grown.both_ways.where("forward").drop("forward") if grown.directed else grown.edges
    near = local.join(reach.select(F.col("id").alias("src")), "src", "left_semi").unionByName(local.join(reach.select(F.col("id").alias("dst")), "dst", "left_semi"), allowMissingColumns=True)
    part = LabeledGraph(grown.vertices, near.select("src", "dst", "elabel").distinct(), grown.directed)
    rebuilt = build_index(part, index.layout.n2, bits=index.layout.bits or None, hashes=index.layout.hashes, classes=index.layout.classes, edge_labels=index.layout.edge_labels)
    fresh = rebuilt.rows.join(changed, "id", "left_semi")
    kept = index.rows.drop("label_bucket").join(changed, "id", "left_anti")
    return NeighbourhoodIndex(kept.unionByName(fresh.select(*kept.columns)), index.layout), grown


def maintain(stream: DataFrame, state: dict[str, object], checkpoint: str, after: Callable[[dict[str, object], DataFrame], None] | None = None) -> object:
    """Keep state['index'] and state['graph'] up to date with a stream of edges; after sees each batch."""

    def batch(new: DataFrame, _: int) -> None:
        if new.isEmpty():
            return
        new = cut(new)
        index, graph = updated_index(state["index"], state["graph"], new)
        state["graph"] = LabeledGraph(graph.vertices, cut(graph.edges), graph.directed)
        state["index"] = NeighbourhoodIndex(cut(index.rows), index.layout)
        if after:
            after(state, new)

    return stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def standing_query(p: Pattern, theta: int, emit: Callable[[DataFrame], None]) -> Callable[[dict[str, object], DataFrame], None]:
    """For maintain: hands on the matches that each batch of new edges completes, searched from these edges on."""

    def after(state: dict[str, object], new: DataFrame) -> None:
        emit(match_new_edges(state["graph"], state["index"], p, theta, new).mappings)

    return after


def standing_matches(found: DataFrame, p: Pattern, new: DataFrame) -> DataFrame:
    """Of the matches found on the grown graph, those that use one of the new edges."""
    ends = new.select(F.least("src", "dst").alias("s"), F.greatest("src", "dst").alias("d")).distinct()
    edges = F.array(*(F.when(has_edge(p, F.col("present"), e), F.struct(F.least(f"m{a}", f"m{b}").alias("s"), F.greatest(f"m{a}", f"m{b}").alias("d"))) for e, (a, b, _) in enumerate(p.edges)))
    used = found.withColumn("q", F.explode(F.filter(edges, lambda x: x.isNotNull()))).withColumn("s", F.col("q.s")).withColumn("d", F.col("q.d"))
    return used.join(ends, ["s", "d"], "left_semi").select(*found.columns).distinct()
