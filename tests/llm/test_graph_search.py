import numpy as np

from conceptbridge.llm import graph_search as gs


def brute(rows, every, k):
    ids = np.array([r[0] for r in rows])
    v = np.array([r[1] for r in rows], float)
    out = {}
    for i in np.flatnonzero(ids % every == 0):
        d = np.sqrt(((v - v[i]) ** 2).sum(axis=1))
        keep = np.arange(len(ids)) != i
        order = np.lexsort((ids[keep], d[keep]))[:k]
        out[int(ids[i])] = list(zip(ids[keep][order].tolist(), d[keep][order].tolist(), strict=True))
    return out


def answers(df):
    out = {}
    for r in df.orderBy("query_id", "rank").collect():
        out.setdefault(r.query_id, []).append((r.vec_id, r.score))
        assert r["rank"] == len(out[r.query_id])
    return out


def test_recall_on_given_vectors(spark):
    df = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    want = brute([(r.vec_id, r.embedding) for r in df.collect()], 100, 10)
    got = answers(gs.nearest(df))
    assert got.keys() == want.keys()
    hits = [len({a for a, _ in got[q]} & {a for a, _ in want[q]}) / 10 for q in want]
    assert np.mean(hits) >= 0.95
    for q in got:
        exact = dict(want[q])
        assert all(abs(s - exact[a]) < 1e-9 for a, s in got[q] if a in exact)


def test_copies_ties_and_few_rows(spark):
    rows = [(k, [1.0, 2.0]) for k in range(300)] + [(300, [1.0, 2.5]), (400, [9.0, 9.0])]
    schema = "vec_id long, embedding array<float>, shard int"
    df = spark.createDataFrame([(*r, 0) for r in rows], schema)
    assert answers(gs.nearest(df)) == brute(rows, 100, 10)
    few = [(0, [1.0]), (1, [3.0]), (2, [0.5])]
    assert answers(gs.nearest(spark.createDataFrame([(*r, 0) for r in few], schema))) == brute(few, 100, 10)


def test_vectors_that_take_no_part(spark):
    rows = [(0, [1.0, 0.0]), (100, None), (200, [0.0, 0.0]), (300, [float("nan"), 1.0]), (400, [float("inf"), 1.0]), (500, [None, 1.0]), (None, [1.0, 1.0]), (600, []), (7, [0.0, 1.0]), (700, [1.0, 0.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    assert answers(gs.nearest(df)) == {0: [(7, 2.0**0.5)]}
    assert gs.nearest(df.limit(0)).count() == 0


def test_pruned_lists_are_diverse():
    rng = np.random.default_rng(1)
    v = rng.normal(size=(2000, 8)).astype(np.float32)
    graph, start = gs.build_graph(v)
    assert graph.shape == (2000, gs.DEGREE) and 0 <= start < 2000
    for p in range(0, 2000, 97):
        near = graph[p][graph[p] >= 0]
        assert len(set(near)) == len(near) and p not in near
    seen, front = {start}, [start]
    while front:
        front = [int(x) for p in front for x in graph[p] if x >= 0 and int(x) not in seen and not seen.add(int(x))]
    assert len(seen) >= 1990


def test_scores_are_those_of_doubles(spark):
    rows = [(0, [16777216.0, 1.0]), (1, [16777217.0, 1.0]), (2, [16777218.0, 1.0]), (3, [1e300, 1.0]), (4, [-1.5e308, 1.0]), (100, [1.5e308, 2.0]), (5, [16777216.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = answers(gs.nearest(df))
    assert got[0][:3] == [(5, 0.0), (1, 1.0), (2, 2.0)] and len(got[0]) == 6 and got[0][3] == (3, 1e300)
    assert [i for i, _ in got[100]] == [3, 0, 1, 2, 5, 4] and got[100][0][1] < float("inf")


def full_shard():
    """A full shard of clustered vectors, a quarter of them near copies of others."""
    rng = np.random.default_rng(2)
    n = gs.POINTS_PER_SHARD // 4
    v = rng.normal(size=(64, 64))[rng.integers(64, size=3 * n)] + 0.3 * rng.normal(size=(3 * n, 64))
    near = v[rng.integers(len(v), size=n)]
    v = np.concatenate([v, near + 0.005 * rng.normal(size=near.shape)]).astype(np.float32)
    return v[rng.permutation(len(v))]


def test_recall_in_a_full_shard(spark):
    v = full_shard()
    assert len(v) == gs.POINTS_PER_SHARD
    rows = [(k, x.tolist()) for k, x in enumerate(v)]
    used = gs.usable(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), "vec_id", "embedding")
    want = brute(rows, 80, 10)
    got = answers(gs.search(gs.build_index(used, 1), used.where("vec_id % 80 = 0"), 1))
    assert got.keys() == want.keys()
    recall = np.mean([len({a for a, _ in got[q]} & {a for a, _ in want[q]}) / 10 for q in want])
    assert recall >= 0.95


def test_many_vectors_are_routed_by_pivots(spark, monkeypatch):
    """Cells of pivots, split where they outgrow a shard; what is stored on the way are rows of points, never whole shards."""
    for name, value in {"POINTS_PER_SHARD": 40, "POINTS_PER_PIVOT": 40, "LEAST_SHARDS": 4, "QUERIES_PER_BLOCK": 8}.items():
        monkeypatch.setattr(gs, name, value)
    stored, written = [], gs.written
    monkeypatch.setattr(gs, "written", lambda df, where: stored.append(df) or written(df, where))
    given = [(r.vec_id, r.embedding) for r in spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet").collect()]
    rows = given + [(10**6 + k, given[0][1]) for k in range(300)] + [(2 * 10**6 + k, [1.0, float(k)]) for k in range(5)]
    got = answers(gs.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<float>")))
    short = brute(rows[-5:], 100, 10)
    want = brute(rows[:-5], 100, 10) | short
    assert got.keys() == want.keys() and all(got[q] == short[q] for q in short)
    assert all(got[q] == want[q] for q in (10**6, 10**6 + 100, 10**6 + 200))
    assert np.mean([len({a for a, _ in got[q]} & {a for a, _ in want[q]}) / len(want[q]) for q in want]) >= 0.9
    assert stored and not any(t == "binary" for df in stored for _, t in df.dtypes)
