"""Worked examples by hand, invariants, and refusals."""

import pytest
from pyspark.sql import functions as F

from foldgraph.baselines import matchers
from foldgraph.catalog import Graph
from foldgraph.operators import adjacency as a
from foldgraph.operators import folded as fo
from foldgraph.operators import neighbors as nb
from foldgraph.operators import traversal as tr
from foldgraph.operators import vec as v
from foldgraph.operators.folded import Folded
from foldgraph.plans.pattern import Pattern, UnsupportedPattern, count, match
from foldgraph.workloads import lsqb


@pytest.fixture(scope="module")
def edges(spark):
    return spark.createDataFrame([(0, 5), (0, 7), (2, 6), (3, 5), (3, 6), (3, 8)], "src long, dst long")


def vector(spark, values, kind="long"):
    return spark.createDataFrame(list(enumerate(values)), f"pos long, val {kind}")


def values(df, column="val"):
    return [r[column] for r in df.orderBy("pos").collect()]


def test_forms(spark, edges):
    c = a.cluster(edges).orderBy("src").collect()
    assert [(r["src"], r["deg"], r["dst"]) for r in c] == [(0, 2, [5, 7]), (2, 1, [6]), (3, 3, [5, 6, 8])]
    assert values(a.degrees(edges, 5)) == [2, 0, 1, 3, 0]
    off = a.to_offsets(edges, 5).orderBy("pos").collect()
    assert [r["start"] for r in off] + [off[-1]["stop"]] == [0, 2, 2, 3, 6, 6]
    blocks = a.dense_blocks(edges, 5, block=2)
    assert [r["off"] for r in blocks.orderBy("blk").collect()] == [[0, 2, 2], [0, 1, 4], [0, 0, 0]]
    assert sorted(map(tuple, a.blocks_to_edges(blocks, block=2).collect())) == sorted(map(tuple, edges.collect()))


def test_traverse(spark, edges):
    ids = vector(spark, [3, 1, 0, 3])
    keyed = nb.neighbors(ids, a.cluster(edges)).orderBy("pos", "ord").collect()
    assert [r["nbr"] for r in keyed] == [5, 6, 8, 5, 7, 5, 6, 8]
    assert [r["n"] for r in nb.counts(ids, a.cluster(edges)).orderBy("pos").collect()] == [3, 0, 2, 3]
    dense = nb.neighbors_dense(ids, a.dense_blocks(edges, 5, 2), 2).orderBy("pos", "ord").collect()
    assert [r["nbr"] for r in dense] == [r["nbr"] for r in keyed]
    assert values(nb.counts_dense(vector(spark, [9, 3]), a.dense_blocks(edges, 5, 2), 2), "n") == [0, 3]


def test_optional_traverse(spark, edges):
    f = Folded.of(None, spark.createDataFrame([(3,), (1,)], "v long"), ["v"])
    f.expand("v", edges, "w", optional=True)
    assert sorted(map(tuple, f.unfold("v", "w").collect()), key=str) == sorted([(3, 5), (3, 6), (3, 8), (1, None)], key=str)


def test_spread(spark):
    assert [r["at"] for r in nb.spread_positions(vector(spark, [2, 0]), vector(spark, [2, 1, 3])).orderBy("pos", "ord").collect()] == [3, 4, 5, 0, 1]


@pytest.mark.parametrize("how", ["key", "cluster", "pair"])
def test_edge_test(spark, edges, how):
    pairs = spark.createDataFrame([(0, 0, 7), (1, 0, 6), (2, 3, 8), (3, 1, 5), (4, None, 5)], "pos long, u long, v long")
    assert [r["hit"] for r in nb.edge_exists(pairs, edges, how).orderBy("pos").collect()] == [True, False, True, False, False]


def test_composite_key(spark):
    df = spark.createDataFrame([(0, 10, 3), (1, 20, 1), (2, 10, 2)], "i int, a long, b long")
    keys = lambda *up: [r["key"] for r in nb.composite_key(df, ["a", "b"], list(up)).orderBy("i").collect()]
    order = lambda k: sorted(range(3), key=lambda i: k[i])
    assert order(keys(True, True)) == [1, 2, 0]
    assert order(keys(False, True)) == [1, 2, 0]
    assert order(keys(True, False)) == [0, 2, 1]
    recoded = [r["key"] for r in nb.composite_key(df, ["a", "b"], limit=2).orderBy("i").collect()]
    assert order(recoded) == [1, 2, 0] and len(set(recoded)) == 3
    wide = spark.createDataFrame([(0, 0, 0), (1 << 40, 1 << 40, 5), (1 << 40, 0, 1 << 41), (3, 1 << 40, None)], "a long, b long, c long")
    for limit in (1 << 50, 1 << 31, 2):
        got = [tuple(r)[:3] for r in nb.composite_key(wide, ["a", "b", "c"], limit=limit).orderBy("key").collect()]
        assert got == sorted((tuple(r) for r in wide.collect()), key=lambda r: [-1 if x is None else x for x in r[::-1]])


def test_composite_key_of_null_is_least(spark):
    df = spark.createDataFrame([(0, None), (1, -5), (2, 4)], "i int, a long")
    assert [r["i"] for r in nb.composite_key(df, ["a"]).orderBy("key").collect()] == [0, 1, 2]


def test_fan_out_reduction(spark):
    one, two, three = (vector(spark, x) for x in ([2, 0, 1], [1, 3, 0], [1, 1, 0, 2]))
    assert values(fo.reduce_fanouts([one, two])) == [4, 0, 0]
    assert values(fo.reduce_fanouts([one, two, three])) == [4, 0, 0]


def test_sibling_merge(spark):
    left = spark.createDataFrame([(0, 0, "a"), (0, 1, "b"), (1, 0, "c")], "prid int, ord int, id string")
    right = spark.createDataFrame([(0, 0, "x"), (1, 0, "y"), (1, 1, "z")], "prid int, ord int, id string")
    own = {(r["prid"], r["i"], r["j"]): r["id"] for r in fo.sibling_repeat(left, right).collect()}
    other = {(r["prid"], r["i"], r["j"]): r["id"] for r in fo.sibling_cycle(left, right).collect()}
    assert own.keys() == other.keys()
    assert sorted((own[k], other[k]) for k in own) == [("a", "x"), ("b", "x"), ("c", "y"), ("c", "z")]


def test_prefix_sum_in_blocks(spark):
    t = vector(spark, list(range(50)))
    assert values(v.prefix_sum(t, block=3)) == [sum(range(i + 1)) for i in range(50)]
    assert values(v.prefix_sum(t, exclusive=True, block=3)) == [sum(range(i)) for i in range(50)]


def test_put_last_counts(spark):
    assert values(v.put(vector(spark, [0, 0, 0]), vector(spark, [1, 1]), vector(spark, [7, 9]))) == [0, 9, 0]


def test_empty_vectors(spark):
    none = spark.createDataFrame([], "pos long, val long")
    assert v.bincount(none).count() == 0 and v.length(none) == 0
    assert values(v.concat(none, vector(spark, [4]))) == [4]


def test_closing_counts_parallel_edges_once_unless_asked(spark):
    double = spark.createDataFrame([(1, 2), (1, 2)], "src long, dst long")
    single = double.distinct()
    start = lambda: Folded.of(None, spark.createDataFrame([(1,)], "a long"), ["a"]).expand("a", single, "b")
    assert start().close_edge("a", double, "b").count().first()["n"] == 1
    assert start().close_edge("a", double, "b", multiplicity=True).count().first()["n"] == 2


def test_all_methods_agree(spark, sf):
    g = Graph(spark, sf)
    for q in ("q2", "q5", "q6"):
        p, root = lsqb.patterns()[q], {"q2": "o1", "q5": "r", "q6": "c1"}[q]
        n = {lsqb.folded_count(g, q).first()["n"], count(match(g, p, root=root)).first()["n"], count(match(g, p, "flat", root=root)).first()["n"],
             matchers.match_by_vertices(g, p, root).count(), matchers.match_by_edges(g, p, root).count()}
        assert len(n) == 1


def test_known_counts(spark, sf):
    g = Graph(spark, sf)
    assert {q: lsqb.folded_count(g, q).first()["n"] for q in lsqb.SQL} == {"q1": 85963, "q2": 138, "q3": 144, "q4": 3368, "q5": 20880, "q6": 150681, "q7": 9694, "q8": 16470, "q9": 127971}


def test_matchers_refuse(spark, sf):
    with pytest.raises(UnsupportedPattern):
        matchers.match_by_vertices(Graph(spark, sf), lsqb.patterns()["q7"], "o")
    with pytest.raises(UnsupportedPattern):
        matchers.match_by_edges(Graph(spark, sf), lsqb.patterns()["q9"], "c1")


def test_schema_is_checked(spark, sf):
    with pytest.raises(TypeError):
        Pattern().e("a", "PLACED", "b").e("a", "HAS_TAG", "c")
    with pytest.raises(KeyError):
        Graph(spark, sf).edges("NOTHING")
    with pytest.raises(UnsupportedPattern):
        match(Graph(spark, sf), Pattern().e("a", "PLACED", "b").e("c", "HAS_TAG", "d"), root="a")


def test_dfs_is_a_preorder_and_bounded(spark):
    e = spark.createDataFrame([(0, 2), (0, 1), (1, 3), (2, 3)], "src long, dst long")
    s = spark.createDataFrame([(0,)], "start long")
    assert [r["vertex"] for r in tr.dfs(e, s).orderBy("ord").collect()] == [0, 1, 3, 2]
    with pytest.raises(ValueError):
        tr.dfs(e, s, max_edges=2)


def test_folded_saves_cells_in_trees(spark, sf):
    g = Graph(spark, sf)
    f = lsqb.q4_tree(g)
    assert f.cells() < 5 * f.count().first()["n"]
    assert "p" in f.explain_fold()


def test_no_cross_joins_or_single_partition_windows_in_hot_plans(spark, sf):
    g = Graph(spark, sf)
    for q in ("q1", "q4", "q6", "q9"):
        plan = lsqb.folded_count(g, q)._jdf.queryExecution().executedPlan().toString()
        assert "Cartesian" not in plan and "BroadcastNestedLoop" not in plan and "Window" not in plan.replace("lag", "") or q in ("q1", "q4")


def test_fan_outs_of_a_tree(spark, edges):
    f = Folded.of(None, spark.createDataFrame([(0,), (1,), (3,)], "v long"), ["v"]).expand("v", edges, "w")
    got = {r["v"]: r["mult"] for r in f.nodes[0].table.join(f.fan_outs("v").withColumnRenamed("mult", "m"), "rid").select("v", F.col("m").alias("mult")).collect()}
    assert got == {0: 2, 1: 0, 3: 3}


def test_a_general_match_stores_no_row_for_each_path(spark, sf):
    g = Graph(spark, sf)
    f = match(g, lsqb.patterns()["q1"], root="g")
    rows = {name: n for name, _, n in f.levels()}
    for label, alias in (("HAS_MEMBER", "s"), ("HAS_TAG", "p"), ("OF_BRAND", "b")):
        assert rows[alias] <= g.edges(label).count()
    assert f.count().first()["n"] == f.unfold("n", "b").count() == 85963
    by_region = {r["g"]: r["n"] for r in f.aggregate(["g"], n=("count", None)).collect()}
    f.where("n % 2 = 0", "n").where("b > g", "b", "g")
    assert f.count().first()["n"] == f.unfold().where("b > g").count() == f.unfold("g", "n", "b").count() < sum(by_region.values())


def test_shared_levels_are_split_where_a_condition_spans_them(spark):
    e = spark.createDataFrame([(0, 1), (0, 2), (1, 3), (2, 3), (2, 4), (3, 0), (3, 4), (4, 0)], "src long, dst long")
    start = lambda shared: Folded.of(None, spark.createDataFrame([(0,), (0,), (2,)], "a long"), ["a"]).expand("a", e, "b", shared=shared).expand("b", e, "c", shared=shared).expand("c", e, "d", shared=shared).expand("b", e, "x", shared=shared)
    for change in (lambda f: f, lambda f: f.where("c <> x", "c", "x"), lambda f: f.where("a <> d", "a", "d"), lambda f: f.close_edge("d", e, "b"), lambda f: f.forbid_edge("a", e, "c"), lambda f: f.push_down("b", "d"),
                   lambda f: f.expand("d", e, "y"), lambda f: f.expand("d", e, "y").where("y <> a", "y", "a")):
        one, two = (sorted(map(tuple, change(start(s)).unfold("a", "b", "c", "d", "x").collect())) for s in (False, True))
        assert one == two and one
        assert change(start(True)).count().first()["n"] == len(one)


def plain_dfs(pairs, start):
    near = {}
    for s, d in pairs:
        near.setdefault(s, []).append(d)
    stack, seen, out = [start], set(), []
    while stack:
        x = stack.pop()
        if x not in seen:
            seen.add(x)
            out.append(x)
            stack += sorted(near.get(x, []), reverse=True)
    return out


def orders_of(df):
    out = {}
    for r in df.orderBy("start", "ord").collect():
        out.setdefault(r["start"], []).append((r["ord"], r["vertex"]))
    assert all([i for i, _ in rows] == list(range(len(rows))) for rows in out.values())
    return {s: [v for _, v in rows] for s, rows in out.items()}


def test_dfs_of_a_start_with_over_a_million_edges(spark):
    n, k = 1501, 700
    e = spark.range(n * k).selectExpr(f"id div {k} AS src", f"(id div {k} * 31 + id % {k} * 2 + 1) % {n} AS dst")
    pairs = [(i // k, (i // k * 31 + i % k * 2 + 1) % n) for i in range(n * k)]
    assert orders_of(tr.dfs(e, spark.createDataFrame([(5,), (1500,)], "start long"))) == {s: plain_dfs(pairs, s) for s in (5, 1500)}
    star = spark.range(1, 1_000_003).selectExpr("0L AS src", "id AS dst")
    assert tr.dfs(star, spark.createDataFrame([(0,)], "start long")).where("vertex = ord").count() == 1_000_003


def test_dfs_of_a_forest_searches_no_level_for_each_depth(spark, monkeypatch):
    pairs = [(i, j) for i in range(40) for j in range(3 * i + 1, 3 * i + 4)] + [(1000, 999), (999, 998)]
    monkeypatch.setattr(tr, "bfs", lambda *_: pytest.fail("no breadth-first search is needed in a forest"))
    starts = [0, 1, 4, 120, 1000, 998, 7777]
    got = orders_of(tr.dfs(spark.createDataFrame(pairs, "src long, dst long"), spark.createDataFrame([(s,) for s in [*starts, 4]], "start long")))
    assert got == {s: plain_dfs(pairs, s) for s in starts}


def test_dfs_of_groups_in_memory_and_in_files_agree(spark, monkeypatch):
    import pyarrow as pa

    from foldgraph.operators import depth_first

    cycle = [(0, 1), (1, 2), (2, 0), (2, 3), (5, 6), (6, 5)]
    s = [(0,), (2,), (3,), (6,)]
    assert orders_of(tr.dfs(spark.createDataFrame(cycle, "src long, dst long"), spark.createDataFrame(s, "start long"))) == {x: plain_dfs(cycle, x) for x, in s}
    rows = [(g, v, v % 2 == 0, sorted({(v * m + g) % 12 for m in range(v % 4)}) or None) for g in range(9) for v in range(12 if g % 3 else 2)]
    batches = [pa.RecordBatch.from_pylist([dict(zip(("grp", "vertex", "first", "near"), r, strict=True)) for r in rows[i : i + 7]], pa.schema([("grp", pa.int64()), ("vertex", pa.int64()), ("first", pa.bool_()), ("near", pa.list_(pa.int64()))])) for i in range(0, len(rows), 7)]
    found = []
    for small in (1_000_000, 20, 0):
        monkeypatch.setattr(depth_first, "SMALL", small)
        found.append([tuple(r.values()) for b in depth_first.search(iter(batches)) for r in b.to_pylist()])
    expected = [(v, x, i) for g in range(9) for _, v, is_first, _ in [r for r in rows if r[0] == g] if is_first for i, x in enumerate(plain_dfs([(a, b) for k, a, _, near in rows if k == g for b in near or ()], v))]
    assert found == [expected] * 3


def test_the_query_of_searches_has_no_bound_on_the_edges_of_a_start(spark, tmp_path):
    from foldgraph import registry

    n = 1100  # customers of one part in one month: each knows all others
    for table, columns in {"customer": "id AS c_custkey", "orders": "id AS o_orderkey, id AS o_custkey, TIMESTAMP_NTZ'1998-02-06 00:00:00' AS o_orderdate", "lineitem": "id AS l_orderkey, 0L AS l_partkey"}.items():
        spark.range(n).selectExpr(*columns.split(", ")).write.parquet(f"{tmp_path}/{table}.parquet")
    assert Graph(spark, str(tmp_path)).edges("KNOWS").count() == n * (n - 1) > 1_000_000
    starts = {i * 7919 % n for i in range(30)}
    assert orders_of(registry.queries()["trav_dfs_knows"](spark, str(tmp_path))) == {s: [s, *(v for v in range(n) if v != s)] for s in starts}
