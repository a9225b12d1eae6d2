"""The graph engine against worked examples, invariants and brute force."""

import random

import pytest
from pyspark.sql import functions as F

from hopreach.operators import baselines, query, unfold, workload
from hopreach.operators.components import condense, strong_components, tarjan
from hopreach.operators.graph import Graph, normalize_edges
from hopreach.operators.index import build_index, load, occurrence_lists, save
from hopreach.operators.orders import order_violations, second_order, take_by_heap, take_by_stack, two_orders

EXAMPLE = ["ab", "bd", "be", "cd", "de", "eb", "fg", "gh", "hf"]


def graph(spark, edges, vertices=None):
    frame = spark.createDataFrame([tuple(e) for e in edges], "src long, dst long")
    return normalize_edges(frame, spark.createDataFrame([(v,) for v in vertices], "vid long") if vertices else None)


@pytest.fixture(scope="module")
def example(spark):
    return build_index(graph(spark, [(ord(a) - 97, ord(b) - 97) for a, b in EXAMPLE]))


def queries(spark, rows):
    return spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "qid long, u long, v long, k int")


def answered(frame):
    return {r.qid: r.reachable for r in frame.collect()}


def reach(edges, u, v, k):
    front, seen, hop = {u}, {u}, 0
    if k is not None and k < 0:
        return False
    while v not in seen and front and (k is None or hop < k):
        front = {b for a, b in edges if a in front} - seen
        seen |= front
        hop += 1
    return v in seen


def test_example_labels(example):
    rows = {r.vid: r for r in example.vertices.collect()}
    assert {v: (r.tin, r.tout, r.lvl, r.echo_gap, r.ord1, r.ord2) for v, r in rows.items()} == {
        0: (1, 10, 1, 2, 0, 2), 1: (2, 9, 2, 1, 3, 3), 2: (11, 16, 1, 2, 1, 1), 3: (12, 15, 2, 1, 3, 3),
        4: (5, 8, 3, 1, 3, 3), 5: (17, 24, 1, 3, 2, 0), 6: (18, 23, 2, 2, 2, 0), 7: (19, 22, 3, 1, 2, 0),
    }
    nodes = {r.vid: [tuple(x) for x in r.occ] for r in example.occurrences.collect()}
    assert nodes[1] == [(2, 2), (6, 4)] and nodes[4] == [(5, 3), (13, 3)] and nodes[5] == [(17, 1), (20, 4)]
    assert example.meta["roots"] == 3 and example.meta["echoes"] == 4


def test_example_answers(spark, example):
    asked = [(0, 4, 2), (0, 3, 1), (0, 2, 9), (2, 1, 3), (5, 4, 1), (5, 2, 3), (0, 0, 0), (0, 1, 0), (7, 6, 2), (0, 25, 3), (3, 3, -1)]
    expected = [True, False, False, True, False, False, True, False, True, False, False]
    assert answered(query.answer(queries(spark, asked), example)) == dict(enumerate(expected))
    # With the orders off, the echo gap alone stops the last search before any hop.
    trace = []
    query.answer(queries(spark, [(5, 2, 3)]), example, cuts={"gap"}, trace=trace)
    assert len(trace) == 1


def test_variants_agree_on_random_graphs(spark):
    rng = random.Random(7)
    # Forty small graphs side by side: vertex ids of graph i start at 100 * i.
    edges, asked = set(), []
    for i in range(40):
        n = rng.randint(2, 12)
        own = {(rng.randrange(n), rng.randrange(n)) for _ in range(rng.randint(1, 2 * n))}
        edges |= {(100 * i + a, 100 * i + b) for a, b in own if a != b}
        ends = sorted({x for e in edges for x in e if x // 100 == i})
        asked += [(rng.choice(ends), rng.choice(ends), rng.choice([0, 1, 2, 3, 4, 6, None])) for _ in range(15) if ends]
    truth = {i: reach(edges, *q) for i, q in enumerate(asked)}
    g = graph(spark, edges)
    ix = build_index(g)
    asks = queries(spark, asked)
    for how in ({}, {"cuts": set()}, {"cuts": {"level"}, "probe": "scan"}, {"side": "forward"}, {"side": "backward"}, {"cuts": {"gap"}}):
        assert answered(query.answer(asks, ix, **how)) == truth, how
    bounded = asks.where("k is not null")
    limited = {q: a for q, a in truth.items() if asked[q][2] is not None}
    assert answered(query.answer(bounded, ix, dedupe=False)) == limited
    assert answered(baselines.bfs_answer(g, asks)) == truth
    assert answered(baselines.bfs_answer(g, bounded, bidirectional=True)) == limited
    assert answered(baselines.order_search_answer(ix, asks)) == truth
    assert answered(baselines.hop_label_answer(g, asks, hubs=5)) == truth
    assert answered(baselines.cover_answer(baselines.build_cover_index(g, 6), bounded)) == limited
    for budget in (3, 60):
        assert answered(baselines.cover_answer(baselines.build_cover_index(g, 6, budget), bounded)) == limited
    free = {i: reach(edges, u, v, None) for i, (u, v, _) in enumerate(asked)}
    assert answered(baselines.condensed_reach(ix, asks)) == free
    assert answered(baselines.interval_reach_answer(ix, asks)) == free
    assert order_violations(ix.dag, ix.vertices.select("comp", "ord1", "ord2").distinct()).first()[0] == 0
    assert unfold.interval_crossings(ix.tree).first()[0] == 0
    assert ix.tree.count() == ix.meta["edges"] + ix.meta["roots"]


def test_components_by_rounds_equal_one_task(spark):
    rng = random.Random(3)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(90)]
    g = graph(spark, edges)
    by_rounds = {r.vid: r.comp for r in strong_components(g, one_task=0).collect()}
    at_once = {r.vid: r.comp for r in strong_components(g).collect()}
    assert by_rounds == at_once
    simple = {(a, b) for a, b in edges if a != b}
    for a in range(0, 60, 7):
        for b in range(60):
            if a in at_once and b in at_once:
                assert (at_once[a] == at_once[b]) == (reach(simple, a, b, None) and reach(simple, b, a, None))


def test_three_second_orders(spark):
    rng = random.Random(5)
    for _ in range(60):
        n = rng.randint(1, 14)
        out = [sorted({rng.randrange(v + 1, n) for _ in range(rng.randint(0, 3))}) if v + 1 < n else [] for v in range(n)]
        layer = [0] * n
        for v in range(n):
            for t in out[v]:
                layer[t] = max(layer[t], layer[v] + 1)
        ord1 = [0] * n
        for i, v in enumerate(sorted(range(n), key=lambda v: (layer[v], v))):
            ord1[v] = i
        assert take_by_heap(n, out, ord1) == take_by_stack(n, out, ord1)
    edges = {(a, b) for a, b in ((rng.randrange(40), rng.randrange(40)) for _ in range(80)) if a < b}
    g = graph(spark, edges)
    dag = condense(g, strong_components(g))
    layered = two_orders(dag, one_task=0)
    expected = {r.comp: (r.layer, r.ord1, r.ord2) for r in layered.collect()}
    assert {r.comp: (r.layer, r.ord1, r.ord2) for r in two_orders(dag).collect()} == expected
    for method in ("heap", "stack"):
        assert {r.comp: r.ord2 for r in second_order(dag, layered.select("comp", "ord1"), method).collect()} == {c: x[2] for c, x in expected.items()}


def test_tarjan():
    assert tarjan(3, [[1], [0], [0]])[0] == tarjan(3, [[1], [0], [0]])[1] != tarjan(3, [[1], [0], [0]])[2]


def test_edge_cases(spark, tmp_path):
    empty = build_index(graph(spark, [(1, 1)]))  # a loop leaves a vertex without edges
    assert answered(query.answer(queries(spark, [(1, 1, 0), (1, 2, 3)]), empty)) == {0: True, 1: False}
    cycle = build_index(graph(spark, [(i, (i + 1) % 50) for i in range(50)]))
    assert answered(query.answer(queries(spark, [(0, 49, 48), (0, 49, 49), (1, 0, 48), (1, 0, 49), (1, 0, None)]), cycle)) == {0: False, 1: True, 2: False, 3: True, 4: True}
    ladder = [(3 * i + a, 3 * i + b) for i in range(8) for a, b in ((0, 1), (0, 2), (1, 3), (2, 3))]
    tall = build_index(graph(spark, ladder))
    assert answered(query.answer(queries(spark, [(0, 24, 16), (0, 24, 15), (24, 0, None)]), tall)) == {0: True, 1: False, 2: False}
    star = graph(spark, [(0, i) for i in range(1, 300)] + [(i, 300) for i in range(1, 300)] + [(300, 0)])
    ix = build_index(star, chunk=64)
    assert ix.occurrences.where("vid = 300").count() > 3
    assert answered(query.answer(queries(spark, [(5, 7, 2), (5, 7, 3), (5, 0, 2)]), ix)) == {0: False, 1: True, 2: True}
    save(ix, str(tmp_path / "index"))
    again = load(spark, str(tmp_path / "index"))
    assert query.is_reachable(again, 5, 7, 3) and not query.is_reachable(again, 5, 7, 2)
    assert occurrence_lists(again.tree, 64).count() == ix.occurrences.count()


def walked(tree):
    """(parent, vid) -> tin, tout, size, gap by a walk without rounds."""
    below = {}
    for r in sorted(tree, key=lambda r: r.vid):
        below.setdefault(r.parent, []).append(r)
    out, clock = {}, 1

    def visit(r):
        nonlocal clock
        tin, size, gap = clock, 1, 2_147_483_647
        clock += 1
        for c in [] if r.is_echo else below.get(r.vid, []):
            s, g = visit(c)
            size, gap = size + s, min(gap, 1 if c.is_echo else g + 1 if g < 2_147_483_647 else g)
        out[r.parent, r.vid] = (tin, None, None, None) if r.is_echo else (tin, clock, size, gap)
        clock += 1
        return size, gap

    for r in below.get(-1, []):
        visit(r)
    return out


def test_labels_by_doubling_equal_a_walk(spark):
    rng = random.Random(13)
    some = {(a, b) for a, b in ((rng.randrange(50), rng.randrange(50)) for _ in range(110)) if a != b}
    deep = {(i, i + 1) for i in range(100, 117)} | {(117, 100)}
    star = {(1000, 1001 + i) for i in range(10_000)}
    ix = build_index(graph(spark, some | deep | star))
    rows = ix.tree.collect()
    assert {(r.parent, r.vid): (r.tin, r.tout, r.size, r.echo_gap) for r in rows} == walked(rows)


def test_repeated_qids_are_rows_of_their_own(spark):
    g = graph(spark, [(0, 1), (1, 2), (3, 4)])
    rows = spark.createDataFrame([(1, 0, 2, 2), (1, 3, 0, 2)], "qid long, u long, v long, k int")
    for out in (query.answer(rows, build_index(g)), baselines.bfs_answer(g, rows), baselines.cover_answer(baselines.build_cover_index(g, 2), rows)):
        assert sorted((r.qid, r.u, r.reachable) for r in out.collect()) == [(1, 0, True), (1, 3, False)]


def test_cover_beyond_its_distances(spark):
    g = graph(spark, [(i, i + 1) for i in range(10)])
    asked = [(0, 6, 8), (0, 3, None), (6, 0, 8), (0, 6, 5), (0, 0, None), (2, 4, 2)]
    for budget in (None, 20, 3):
        out = baselines.cover_answer(baselines.build_cover_index(g, 2, budget), queries(spark, asked))
        assert answered(out) == {0: True, 1: True, 2: False, 3: False, 4: True, 5: True}


def test_index_tables_stay_where_they_are(spark, example):
    pairs = spark.createDataFrame([(0, 1, 2, 3)], "qid long, u long, v long, k int")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        for df in (query.attach(pairs, example), query.expand(query.attach(pairs, example), example)):
            plan = df._jdf.queryExecution().executedPlan().toString().split("InMemoryRelation")[0].splitlines()
            scans = [i for i, x in enumerate(plan) if "InMemoryTableScan" in x]
            assert scans and not any("Exchange" in plan[i - 1] for i in scans)
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_waves_and_edge_lists(spark, example, tmp_path):
    from hopreach.operators.graph import encode_vertices
    from hopreach.sources import edge_lists

    asked = queries(spark, [(a, b, k) for a in range(8) for b in range(8) for k in (1, 3)])
    assert answered(query.answer_in_waves(asked, example, 3)) == answered(query.answer(asked, example))
    (tmp_path / "e.txt").write_text("# made up\n\n" + "".join(f"{a[0]}\t{a[1]}\n" for a in EXAMPLE) + "lonely\n")
    raw = edge_lists.read_text(spark, str(tmp_path / "e.txt"))
    edges, names = encode_vertices(raw)
    key = {r.vid: r.vkey for r in names.collect()}
    assert sorted(key[r.src] + key[r.dst] for r in edges.collect()) == sorted(EXAMPLE)
    (tmp_path / "e.csv").write_text("a,b\n#x,y\nb,c\n")
    (tmp_path / "e.json").write_text('{"from": "a", "to": "b"}\n')
    assert edge_lists.read_csv(spark, str(tmp_path / "e.csv")).count() == 2
    assert tuple(edge_lists.read_json(spark, str(tmp_path / "e.json"), "from", "to").first()) == ("a", "b")
    raw.write.orc(str(tmp_path / "orc"))
    assert edge_lists.read_orc(spark, str(tmp_path / "orc")).count() == len(EXAMPLE) + 1
    for kind in ("parquet", "csv", "json"):
        edge_lists.write_answers(query.answer(asked, example), str(tmp_path / kind), kind)
    assert spark.read.parquet(str(tmp_path / "parquet")).count() == 128


def test_sweep_roots_give_the_same_answers(spark):
    edges = [(0, 1), (1, 0), (1, 2), (3, 4), (4, 5), (5, 3), (2, 5)]
    g = graph(spark, edges)
    asked = queries(spark, [(a, b, k) for a in range(6) for b in range(6) for k in (1, 2, 4)])
    assert answered(query.answer(asked, build_index(g))) == answered(query.answer(asked, build_index(g, roots="sweep")))


def test_plans_have_no_cross_join(spark, example):
    known = query.attach(queries(spark, [(0, 4, 2)]), example)
    plan = query.tree_probe(known, example)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_degrees(spark):
    g = graph(spark, [(0, 1), (0, 1), (1, 1), (0, 2)])
    assert {(r.vid, r.out_deg, r.in_deg) for r in g.vertices.collect()} == {(0, 2, 0), (1, 0, 1), (2, 0, 1)}
    assert g.edges.agg(F.count("*")).first()[0] == 2


def test_within_hops_of_all_vertices(spark):
    import __spark_entry__
    from hopreach.sources.graphs import build

    sf_dir = "/root/testdata/sf0.001"
    after = {}
    for r in build(spark, sf_dir, "g1").edges.collect():
        after.setdefault(r.src, set()).add(r.dst)
    expected = set()
    for u in after:
        front, seen = {u}, {u}
        for hop in (1, 2, 3):
            front = {b for a in front for b in after.get(a, ())} - seen
            seen |= front
            expected |= {(u, v, hop) for v in front}
    rows = __spark_entry__.queries()["within_hops_k3_all"](spark, sf_dir).collect()
    assert len(rows) == len(expected) and {(r.src, r.dst, r.hops) for r in rows} == expected
    assert len({r.src for r in rows}) == len(after)


def test_nearest_vectors_of_any_number(spark, tmp_path, monkeypatch):
    from hopreach.sources.graphs import embedding_knn

    rng = random.Random(11)
    vectors = [(i * 3, [rng.uniform(-1, 1) for _ in range(4)]) for i in range(150)]
    spark.createDataFrame(vectors, "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    held = dict((r.vec_id, r.embedding) for r in spark.read.parquet(f"{tmp_path}/embeddings.parquet").collect())

    def cosine(a, b):
        return sum(x * y for x, y in zip(a, b, strict=True)) / (sum(x * x for x in a) ** 0.5 * sum(y * y for y in b) ** 0.5)

    expected = {(u, v) for u in held for v in sorted((w for w in held if w != u), key=lambda w: (-cosine(held[u], held[w]), w))[:3]}
    assert {tuple(r) for r in embedding_knn(spark, str(tmp_path), block=16).collect()} == expected

    refused = spark.range(50_001).selectExpr("id as vec_id", "array(1f, 2f) as embedding")
    monkeypatch.setattr("hopreach.sources.graphs._read", lambda *_: refused)
    assert embedding_knn(spark, "").columns == ["src", "dst"]  # planned, not refused


def test_hop_path_is_the_smallest_shortest_path(spark):
    edges = spark.createDataFrame([(0, 2), (0, 1), (1, 3), (2, 3), (3, 4), (4, 0), (5, 6)], "src long, dst long")
    path = lambda u, v, k: [r.vid for r in query.hop_path(edges, u, v, k).orderBy("step").collect()]
    assert path(0, 4, 3) == [0, 1, 3, 4]
    assert path(0, 4, 2) == [] and path(0, 6, 9) == [] and path(3, 1, 9) == [3, 4, 0, 1]


def test_cost_of_a_plan_and_its_limit(spark):
    from hopreach.operators import metrics

    cost = metrics.spark_cost(spark, lambda: spark.range(0, 100, 1, 3))
    assert cost["finished"] and cost["jobs"] >= 1 and cost["tasks"] >= 3
    late = metrics.spark_cost(spark, lambda: spark.range(0, 10**13, 1, 4).selectExpr("sum(hash(id))"), limit=1.0)
    assert not late["finished"] and late["seconds"] < 30


def test_nearest_vectors_with_copies_zeros_and_nulls_equal_sql(spark, tmp_path):
    import duckdb

    from hopreach import oracles
    from hopreach.sources.graphs import embedding_knn

    rng = random.Random(17)
    some = [[rng.uniform(-1, 1) for _ in range(3)] for _ in range(20)]
    vectors = [*some, *[some[0]] * 30, [3 * x for x in some[1]], [0.0] * 3, [-x for x in some[2]], None]
    rows = [((i * 37) % 101, v) for i, v in enumerate(vectors)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").coalesce(1).write.parquet(f"{tmp_path}/embeddings.parquet")
    expected = duckdb.sql(oracles.RAW["g7"].replace("embeddings", f"'{tmp_path}/embeddings.parquet/*.parquet'")).fetchall()
    for block in (7, 4096):
        assert sorted(map(tuple, embedding_knn(spark, str(tmp_path), block=block).collect())) == sorted(expected)


@pytest.mark.parametrize("name, table", [("index_summary_g1", "orders"), ("udf_lower_bound", "orders"), *((f"sqlfn_{x}", "lineitem") for x in ("gap_excludes", "interval_contains", "level_excludes", "order_excludes"))])
def test_spark_reads_the_table_and_equals_sql(spark, name, table):
    import duckdb

    import __spark_entry__

    sf_dir = "/root/testdata/sf0.001"
    out = __spark_entry__.queries()[name](spark, sf_dir)
    assert any(f.endswith(f"/{table}.parquet") for f in out.inputFiles())
    sql = duckdb.connect()
    sql.execute(f"CREATE VIEW {table} AS FROM '{sf_dir}/{table}.parquet'")
    assert sorted(map(tuple, out.collect())) == sorted(sql.execute(__spark_entry__.oracle_sql()[name]).fetchall())


def test_sequential_orders_of_more_than_two_million_edges(spark):
    n = 300_000
    edges = spark.range(7 * n).select((F.col("id") % n).alias("src"), (F.col("id") % n + 1 + F.floor(F.col("id") / n) * 11).alias("dst"))
    vertices = spark.range(n + 67).toDF("vid")
    dag = Graph(edges, vertices)
    out = second_order(dag, vertices.select(F.col("vid").alias("comp"), F.col("vid").alias("ord1")), "stack")
    targets = [[v + 1 + 11 * i for i in range(7)] if v < n else [] for v in range(n + 67)]
    expected = take_by_stack(n + 67, targets, range(n + 67))
    assert [r.ord2 for r in out.orderBy("comp").collect()] == expected


def test_sweep_roots_by_smallest_source(spark):
    rng = random.Random(23)
    edges = {(rng.randrange(40), rng.randrange(40)) for _ in range(50)} | {(100 + 2 * i + a, 101 + 2 * i - a) for i in range(1001) for a in (0, 1)}
    g = graph(spark, edges)
    out = {}
    for a, b in edges:
        out.setdefault(a, set()).add(b)
    vids, picks, seen = sorted({x for e in edges for x in e}), set(), set()

    def visit(v):
        stack = [v]
        while stack:
            x = stack.pop()
            if x not in seen:
                seen.add(x)
                stack += out.get(x, ())

    for v in [v for v in vids if not any(b == v and a != b for a, b in edges)] + vids:
        if v not in seen:
            picks.add(v)
            visit(v)
    assert {r.vid for r in unfold.sweep_roots(g).collect()} == picks and len(picks) > 1001


def test_hops_of_few_sources_equal_those_of_pairs(spark):
    rng = random.Random(29)
    g = graph(spark, [(rng.randrange(200), rng.randrange(200)) for _ in range(420)])
    sources = [r.vid for r in g.vertices.limit(100).collect()]
    pairs = query.within_hops(g.edges, spark.createDataFrame([(v,) for v in sources], "vid long"), 5).where("src != dst")
    few = query.within_hops_of_few(g.edges, sources, 5)
    assert sorted(map(tuple, few.collect())) == sorted(map(tuple, pairs.collect()))


def test_distances_are_counted_without_writing_pairs(spark, monkeypatch):
    rng = random.Random(31)
    g = graph(spark, [(rng.randrange(300), rng.randrange(300)) for _ in range(700)] + [(300 + i, 301 + i) for i in range(12)])
    n, rows = g.vertices.count(), []
    write = query.settled

    def counting(df):
        out = write(df)
        rows.append(out.count())
        return out

    few = g.vertices.where("vid % 7 = 3").select("vid")
    for k, sources in ((None, None), (3, few)):
        pairs = query.within_hops(g.edges, g.vertices.select("vid") if sources is None else sources, k).where("src != dst")
        want = sorted(map(tuple, pairs.groupBy("hops").count().collect()))
        with monkeypatch.context() as m:
            m.setattr(query, "settled", counting)
            got = workload.distance_histogram(g, k, sources)
        assert sorted(map(tuple, got.collect())) == want and len(want) >= 3
    # 256 sources are bits of one row, so the vertices of two blocks bound what a round writes.
    assert max(rows) <= 2 * n
    assert workload.distance_histogram(g, None, few.limit(0)).collect() == []


def _far_apart(rng, ring):
    """A random part, a ring, a hub of 60 in-edges, and a fringe without in-edges."""
    some = [(rng.randrange(400), rng.randrange(400)) for _ in range(1600)]
    ring = [(400 + i, 400 + (i + 1) % ring) for i in range(ring)] + [(5, 400)]
    return some + ring + [(i, 399) for i in range(60)] + [(600 + i, i) for i in range(40)]


def test_distances_write_no_round(spark, monkeypatch):
    rng = random.Random(47)
    g = graph(spark, _far_apart(rng, 70))
    n, written = g.vertices.count(), []
    write = query.settled

    def counting(df):
        out = write(df)
        written.append(out.count())
        return out

    monkeypatch.setattr(query, "settled", counting)
    told = workload.distance_histogram(g).collect()
    assert max(r.hops for r in told) >= 69
    # A table of sources, however many hops: not a table for each hop.
    assert sum(written) <= n
    written.clear()
    matrix = query.within_hops(g.edges, g.vertices.select("vid"), None)
    assert sum(written) <= n
    assert sorted(map(tuple, told)) == sorted(map(tuple, matrix.groupBy("hops").count().collect()))


def test_distances_by_tasks_and_by_rounds_agree(spark, monkeypatch):
    g = graph(spark, _far_apart(random.Random(53), 5))
    strange = spark.createDataFrame([(-7,), (10**12,), (None,), (3,), (605,)], "vid long")
    few = g.vertices.where("vid % 3 = 1").select("vid")
    for sources, k, backward in ((few.union(strange), 2, True), (few, 0, False)):
        by_task = query.within_hops(g.edges, sources, k, backward)
        counted = query.counted_by_hops(g.edges, sources.where("vid is not null"), k)
        with monkeypatch.context() as m:
            m.setattr(query.reaching, "MOST_EDGES", 10)
            by_round = query.within_hops(g.edges, sources, k, backward)
            assert query.counted_by_hops(g.edges, sources.where("vid is not null"), k) == counted
        assert by_task.schema == by_round.schema
        rows = sorted(map(tuple, by_task.collect()))
        assert rows == sorted(map(tuple, by_round.collect())) and len(rows) == len(set(rows))
    assert query.within_hops(g.edges.limit(0), few, None).collect() == []


def test_nearest_of_many_columns_keep_ties_by_id():
    import numpy as np
    import pyarrow as pa

    from hopreach.operators import nearest

    rng = np.random.default_rng(5)
    rows = rng.integers(-2, 3, (700, 6)).astype(float)
    rows[::9] = rows[0] + 1
    rows[(rows == 0).all(axis=1)] = 1
    a, b = (nearest.Block(pa.array(x.tolist(), pa.list_(pa.float64()))) for x in (rows[:40], rows))
    ids = rng.permutation(700)
    i, far, dst = nearest._best(a, b, np.ones(700, int), np.arange(700), ids, 4)
    every, all_ids = nearest._far(a, b, np.repeat(np.arange(40), 700), np.tile(np.arange(700), 40)).reshape(40, 700), np.argsort(ids)
    for n in range(40):
        want = sorted(zip(every[n, all_ids].tolist(), range(700)))[:4]
        assert list(zip(far[i == n].tolist(), dst[i == n].tolist())) == want
