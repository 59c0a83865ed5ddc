import importlib.util
import os
import subprocess
import sys

import duckdb
import numpy as np
import pytest
from brute import mappings
from graph_support import DATA, ROOT, SMALL, rows
from pyspark.sql import functions as F

from graphsieve.functions.udtf import match_view, register
from graphsieve.lineage import cut
from graphsieve.operators import engine as E
from graphsieve.operators.index import NeighbourhoodIndex, build_index
from graphsieve.operators.results import estimate
from graphsieve.plans.pattern import Pattern
from graphsieve.queries import COACTIVE, FK_CYCLE, ORACLES, QUERIES, base
from graphsieve.sources import graphs as G
from graphsieve.sources.similarity import cosine_counts, cosine_pairs
from graphsieve.sources.tables import graph_from_views, read_graph, write_matches
from graphsieve.streaming import edges as S
from graphsieve.workloads import index_costs

TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO"]


def test_graphs_survive_every_format(spark, tmp_path):
    g = G.copart_graph(spark, SMALL, 38, 200, "type")
    want = rows(g.edges, "src", "dst")
    for fmt in ("parquet", "orc", "json", "csv"):
        g.vertices.write.format(fmt).save(f"file://{tmp_path}/{fmt}v")
        g.edges.write.format(fmt).save(f"file://{tmp_path}/{fmt}e")
        assert rows(read_graph(spark, f"file://{tmp_path}/{fmt}v", f"file://{tmp_path}/{fmt}e", fmt).edges, "src", "dst") == want
    g.vertices.select(F.concat_ws("\t", "id", "label")).write.text(f"file://{tmp_path}/tv")
    g.edges.select(F.concat_ws("\t", "src", "dst")).write.text(f"file://{tmp_path}/te")
    assert rows(read_graph(spark, f"file://{tmp_path}/tv", f"file://{tmp_path}/te", "text").edges, "src", "dst") == want
    g.vertices.createOrReplaceTempView("v_")
    g.edges.createOrReplaceTempView("e_")
    assert rows(graph_from_views(spark, "v_", "e_").edges, "src", "dst") == want
    write_matches(g.edges, f"file://{tmp_path}/out")
    write_matches(g.edges, None, "noop")


def test_registered_graph_holds_every_part(spark, tmp_path):
    """Parts on both sides of key 2000, two or three to an order."""
    keys = [*range(0, 6000, 500), 6001, 19_999]
    lines = [(k // 2, p, 40) for k, p in enumerate(keys)] + [(0, 4000, 38), (1, 4500, 37)]
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long, l_quantity int").write.parquet(f"{tmp_path}/lineitem.parquet")
    spark.createDataFrame([(p, f"t{p % 3}") for p in [*keys, 7000]], "p_partkey long, p_type string").write.parquet(f"{tmp_path}/part.parquet")
    g = base(spark, str(tmp_path))
    orders = [[p for x, p, q in lines if x == o and q >= 38] for o in {x for x, _, _ in lines}]
    edges = {(a, b) for order in orders for a in order for b in order if a < b}
    assert set(rows(g.edges, "src", "dst")) == edges and len(edges) == 9
    assert rows(g.vertices, "id", "label") == sorted((p, f"t{p % 3}") for p in keys)
    assert g.edges.count() > G.copart_graph(spark, str(tmp_path), nmax=2000, label="type").edges.count()


def test_frequent_lines_link_all_their_documents_to_the_first(spark, tmp_path):
    """25 documents share one line, two of them another one, and one document stands alone."""
    hot, other = "the very same line of boilerplate in all of them", "a second line that only two documents share here"
    texts = {k: f"{hot}\nown line of document {k}, long enough to count" for k in range(25)} | {30: other, 31: f" {other.upper()} ", 32: "a line of its own that nobody else has got at all"}
    spark.createDataFrame([(k, "en", t) for k, t in texts.items()], "doc_id long, lang string, text string").write.parquet(f"{tmp_path}/documents.parquet")
    assert rows(QUERIES["doc_shared_lines"](spark, str(tmp_path))) == [*((0, b) for b in range(1, 25)), (30, 31)]


def test_anomalies_of_every_nation_are_searched(spark, tmp_path):
    """Three nations; everything that backtracking finds over the whole foreign-key graph, and nothing else."""
    of = {k: [(i, i % 3) for i in range(6)] for k in ("customer", "supplier")}
    lines = [(o, (o * 5 + k) % 8, (o + k) % 6) for o in range(9) for k in range(2)]
    made = {
        "region": ([(0,)], "r_regionkey long"),
        "nation": ([(n, 0) for n in range(3)], "n_nationkey long, n_regionkey long"),
        "customer": (of["customer"], "c_custkey long, c_nationkey long"),
        "supplier": (of["supplier"], "s_suppkey long, s_nationkey long"),
        "part": ([(p,) for p in range(8)], "p_partkey long"),
        "orders": ([(o, o % 6) for o in range(9)], "o_orderkey long, o_custkey long"),
        "lineitem": (lines, "l_orderkey long, l_partkey long, l_suppkey long"),
    }
    for name, (data, ddl) in made.items():
        spark.createDataFrame(data, ddl).write.parquet(f"{tmp_path}/{name}.parquet")
    g = G.fk_graph(spark, str(tmp_path))
    labels = {i: x for i, x in rows(g.vertices) if x != "region"}
    edges = {(a, b): x for a, b, x in g.edges.select("src", "dst", "elabel").collect() if x != "in_region"}
    want = mappings(FK_CYCLE, 1, labels, edges)
    assert {r[:5]: r[5] for r in rows(QUERIES["fk_anomaly"](spark, str(tmp_path)), *(f"m{v}" for v in range(5)), "distance")} == want
    assert {m[1] // 8 for m in want} == {0, 1, 2}


def test_form_of_graphs(spark):
    v = spark.createDataFrame([(1, "a"), (2, "b")], "id long, label string")
    e = spark.createDataFrame([(2, 1, None), (1, 2, None), (1, 1, None)], "src long, dst long, elabel string")
    g = G.LabeledGraph.of(v, e)
    assert rows(g.edges, "src", "dst") == [(1, 2)]
    bad = G.LabeledGraph(v.unionByName(v), e)
    assert bad.validate()["repeated_ids"] == 2 and bad.validate()["loops"] == 1 and bad.validate()["misdirected"] == 1


def test_random_and_similarity_graphs(spark):
    g = G.random_graph(spark, 300, 8, 20)
    assert g.vertices.count() == 300 and 900 < g.edges.count() <= 1200 and set(g.validate().values()) == {0}
    exact = G.simnet_graph(spark, SMALL, 0.3)
    some = G.simnet_graph(spark, SMALL, 0.3, planes=4, tables=6)
    assert set(rows(some.edges, "src", "dst")) <= set(rows(exact.edges, "src", "dst"))


@pytest.mark.parametrize("block", [3, 7, 8192])
def test_cosines_equal_brute_force(spark, block):
    """Blocks of any size; rows without an id, a vector or a direction; one id twice; cosines that are just a threshold."""
    draw = np.random.default_rng(3)
    vectors = [[float(np.float32(x)) for x in draw.normal(size=4)] for _ in range(30)] + [[1.0, 0.0, 0.0, 0.0], [0.5, 0.5, 0.5, 0.5], [1.0, 1.0, 1.0, 1.0]]
    data = [*enumerate(vectors), (4, vectors[9]), (70, [0.0] * 4), (71, [float("nan"), 1.0, 1.0, 1.0]), (72, [float("inf"), 1.0, 1.0, 1.0]), (73, None), (None, vectors[0])]
    real = [(k, np.array(v)) for k, v in data if k is not None and k not in range(70, 74)]
    cosine = {(a, b, i, j): x @ y / np.sqrt((x @ x) * (y @ y)) for i, (a, x) in enumerate(real) for j, (b, y) in enumerate(real) if a < b}
    least = [-1.0, 0.25, 0.5, 0.999]
    for element in ("float", "double"):
        df = spark.createDataFrame(data, f"vec_id long, embedding array<{element}>")
        counts = dict(rows(cosine_counts(df, least, block)))
        assert counts == {k: sum(w >= t for w in cosine.values()) for k, t in enumerate(least)}
        assert rows(cosine_pairs(df, 0.5, block), "src", "dst") == sorted((a, b) for (a, b, _, _), w in cosine.items() if w >= 0.5)
    with pytest.raises(Exception, match="can't be compared"):
        cosine_counts(spark.createDataFrame([(1, [1.0, 2.0]), (2, [1.0])], "vec_id long, embedding array<float>"), least, block).collect()


def test_counted_cosines_move_no_pairs(spark, tmp_path):
    """5,000 vectors in 12.5 million pairs: what meets are blocks."""
    draw = np.random.default_rng(5)
    spark.createDataFrame([(k, v.tolist()) for k, v in enumerate(draw.normal(size=(5000, 16)).astype("float32"))], "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    df = QUERIES["simnet_threshold"](spark, str(tmp_path))
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert "explode" not in plan and "zip_with" not in plan
    assert {r.percent for r in df.collect()} == {25, 30, 35}


def test_coactive_graph_of_a_pattern(spark, tmp_path):
    """Only edges that the pattern can use are built, all of them, and the search finds what it finds on the whole graph."""
    named = COACTIVE.labels
    between = {(named[a], named[b]) for a, b, _ in COACTIVE.edges}
    events = [(u, 1_700_000_000 + (u * 37 + k * 101) % 900, ("click", "view", "signup")[u // 10 % 3]) for u in range(60) for k in range(3)]
    spark.createDataFrame(events, "user_id long, s long, event_type string").select("user_id", F.timestamp_seconds("s").alias("ts"), "event_type").write.parquet(f"{tmp_path}/events.parquet")
    whole, part = G.coactive_graph(spark, str(tmp_path)), G.coactive_graph(spark, str(tmp_path), 30, between, {"click+view"})
    label = dict(rows(whole.vertices))
    ends = {frozenset(x) for x in between}
    want = [e for e in rows(whole.edges, "src", "dst", "elabel") if e[2] == "click+view" and frozenset((label[e[0]], label[e[1]])) in ends]
    assert want and rows(part.edges, "src", "dst", "elabel") == want and len(want) < whole.edges.count() / 5
    found = [rows(E.mask_match(g, build_index(g), COACTIVE, 1).mappings, "m0", "m1", "m2", "distance") for g in (whole, part)]
    assert found[0] and found[0] == found[1]


def test_sql_functions(spark):
    register(spark)
    p = Pattern.of(TYPES, [(0, 1), (1, 2), (2, 3), (0, 3)]).to_json()
    assert spark.sql(f"SELECT * FROM near_graphs('{p}', 1)").count() == 5
    order = spark.sql("SELECT edges FROM enumeration_order(4, 2) ORDER BY turn").collect()
    assert [r.edges for r in order][:3] == ["1,2", "1,2,3", "1,2,3,4"]
    assert spark.sql(f"SELECT * FROM spanning_trees('{p}', 5, 1)").count() == 5
    assert spark.sql(f"SELECT edge_edit_distance('{p}', '{p}') AS d").first().d == 0
    g = G.copart_graph(spark, SMALL, 38, 200, "type")
    match_view(spark, "found", g, build_index(g), "a:ECONOMY-b:LARGE-c:MEDIUM, c-a", 1)
    assert spark.sql("SELECT min(distance) FROM found WHERE distance <= 1").first()[0] in (0, 1)


def test_streams(spark, tmp_path):
    events = spark.read.parquet(f"{SMALL}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    events.write.parquet(f"file://{tmp_path}/events")
    stream = spark.readStream.schema(events.schema).parquet(f"file://{tmp_path}/events")
    for k, df in enumerate((S.windowed_counts(stream), S.windowed_counts(stream, slide="15 minutes"), S.sessions(stream), S.coactive_stream(stream))):
        q = df.writeStream.format("memory").queryName(f"out{k}").outputMode("append").option("checkpointLocation", f"file://{tmp_path}/c{k}").trigger(availableNow=True).start()
        q.awaitTermination()
        assert spark.table(f"out{k}").count() >= 0
    batch = S.windowed_counts(events)
    closed = spark.table("out0")
    assert closed.join(batch, ["start", "event_type", "n"], "left_anti").count() == 0


def test_index_follows_a_stream_of_edges(spark, tmp_path):
    g = G.copart_graph(spark, SMALL, 38, 200, "type")
    g = G.LabeledGraph(cut(g.vertices), cut(g.edges))
    late = g.edges.where("(src + dst) % 10 = 0")
    early = G.LabeledGraph(g.vertices, cut(g.edges.where("(src + dst) % 10 != 0")))
    ix = build_index(early, bits=640)
    state = {"graph": early, "index": NeighbourhoodIndex(cut(ix.rows), ix.layout)}
    late.coalesce(1).write.parquet(f"file://{tmp_path}/new")
    p = Pattern.of(TYPES, [(0, 1), (1, 2), (2, 3), (0, 3)])
    seen = []

    emitted = S.standing_query(p, 0, lambda found: seen.append(rows(found, "m0", "m1", "m2", "m3")))

    def after(now, new):
        found = E.mask_match(now["graph"], now["index"], p, 0).found
        emitted(now, new)
        assert seen[-1] == rows(S.standing_matches(found, p, new).select("m0", "m1", "m2", "m3"))

    S.maintain(S.edge_stream(spark, f"file://{tmp_path}/new"), state, f"file://{tmp_path}/cp", after).awaitTermination()
    whole = build_index(g, bits=640).rows
    assert state["index"].rows.select(*whole.columns).exceptAll(whole).isEmpty() and whole.exceptAll(state["index"].rows.select(*whole.columns)).isEmpty()
    before = set(rows(E.mask_match(early, build_index(early), p, 0).found, "m0", "m1", "m2", "m3"))
    now = set(rows(E.mask_match(g, build_index(g), p, 0).found, "m0", "m1", "m2", "m3"))
    assert {r[:4] for r in seen[0]} == now - before


def test_index_costs_and_estimate(spark, tmp_path):
    g = G.copart_graph(spark, SMALL, 38, 200, "type")
    costs = {c["index"]: c for c in index_costs(spark, g, f"file://{tmp_path}/ix")}
    assert costs["unit"]["bytes"] < costs["neighbourhood"]["bytes"]
    assert estimate([10, 20, 5], {"a": 2.0}, Pattern.of(["a", "b", "c"], [(0, 1), (1, 2), (0, 2)])) > 0


@pytest.mark.parametrize("name", ["graph_copart_stats", "hnu_n2_exact", "vertex_candidates_relaxed", "approx_t1_mapping", "tree_dfs_t1", "approx_edge_labels", "op_rollup", "edit_distances", "spanning_trees", "sequence_comparison", "enumeration_with_skips", "label_mismatches", "bloom_sizing", "index_saved_and_loaded", "candidate_set_sizes", "plan_costs"])
def test_queries_equal_their_sql(spark, name):
    con = duckdb.connect()
    for f in os.listdir(DATA):
        con.sql(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{DATA}/{f}'")
    got, want = QUERIES[name](spark, DATA), con.sql(ORACLES[name])
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    key = lambda r: tuple(map(str, r))
    assert sorted((tuple(r) for r in got.select(*cols).collect()), key=key) == sorted(want.project(", ".join(cols)).fetchall(), key=key)


def test_entry_works_without_the_corpus_operators(tmp_path):
    """Copies everything but the corpus operators and imports the entry from there."""
    code = f"""
import shutil, sys
shutil.copytree({ROOT!r}, {str(tmp_path / 'r')!r}, ignore=shutil.ignore_patterns('llm', 'corpus_pipeline.py', '.git', '__pycache__'))
sys.path.insert(0, {str(tmp_path / 'r')!r})
import __spark_entry__ as e
assert not any(k.startswith('op1') or k == 'pipeline' for k in e.queries()), 'corpus queries'
assert len(e.queries()) > 60 and set(e.oracle_sql()) <= set(e.queries())
"""
    done = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, cwd=tmp_path)
    assert done.returncode == 0, done.stderr


def test_nothing_else_imports_the_corpus_operators():
    for folder, _, names in os.walk(f"{ROOT}/graphsieve"):
        if "/llm" in folder or "__pycache__" in folder:
            continue
        for n in names:
            if n.endswith(".py"):
                text = open(f"{folder}/{n}").read()
                assert ".llm" not in text and "from llm" not in text, n
    assert importlib.util.find_spec("graphsieve") is not None
