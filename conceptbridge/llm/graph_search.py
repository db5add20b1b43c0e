"""Nearest neighbours by robust-pruned directed graphs of bounded size, one a shard.

Few points are dealt to shards by hash.  Many are dealt to the nearest of a bounded sample of
them, the pivots, and a cell that outgrows a shard is dealt to several by hash; a query then
visits the cells of its nearest pivots, a part that shrinks as they become more.

A point's edges are chosen among its nearest points in the shard: pruning keeps a neighbour only
if no kept one is nearer to it by the relaxed factor.  Edges are then mirrored and overfull lists
pruned again; two long random cycles join everything.  Queries run a beam search over the
shards they visit, from the nearest of some spread entries, and the shards' bests are merged.

Equal vectors are one point that carries its smallest ids (k + 1 answer any query), so big
groups of copies neither clog the graph nor break ties wrongly.  Vectors are merged, ranked and
scored in double precision; the graph walks in single precision over the shard's vectors moved
and scaled so that none is too large for it.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import ship, workspace, written

K = 10
DEGREE, CANDIDATES, QUERY_BEAM, RELAXED = 32, 64, 128, 1.2
ENTRIES, STEP = 256, 4
#: Queries beyond so many meet a shard in several tasks, each of which builds its graph.
POINTS_PER_SHARD, QUERIES_PER_BLOCK, LEAST_SHARDS = 16384, 65536, 8
#: Points a pivot, and what all pivots may count and take in doubles: they travel through the driver.
POINTS_PER_PIVOT, PIVOTS, PIVOT_BYTES = 8192, 16384, 16 << 20
BATCH = 256
SALTS = 64


def _distances(v: np.ndarray, norms: np.ndarray, q: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Squared distances from each row of q to the points at[row]; -1 is no point."""
    d = norms[at] - 2 * np.matmul(v[at], q[:, :, None])[:, :, 0] + (q * q).sum(axis=1)[:, None]
    return np.where(at < 0, np.inf, np.maximum(d, 0))


def entries(n: int, start: int) -> np.ndarray:
    """Where searches may begin: the start and points spread over the shard's order."""
    return np.unique(np.append(np.linspace(0, n - 1, min(n, ENTRIES)).astype(int), start))


def beam_search(v: np.ndarray, norms: np.ndarray, graph: np.ndarray, start: int | np.ndarray, q: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
    """For each row of q the beam nearest points found (-1 where fewer) and squared distances, in no order."""
    n, m, degree = len(q), len(v), graph.shape[1]
    own = (q * q).sum(axis=1)
    start = np.atleast_1d(start)
    first = np.maximum(norms[start] - 2 * (q @ v[start].T) + own[:, None], 0)
    take = min(STEP, len(start))
    at = np.argpartition(first, take - 1, axis=1)[:, :take]
    ids = np.full((n, beam), -1)
    dist = np.full((n, beam), np.inf, np.float32)
    ids[:, :take], dist[:, :take] = start[at], np.take_along_axis(first, at, axis=1)
    done = ids < 0
    stamp = np.full(n * m, -1, np.int32)  # what a row has met
    stamp[(np.arange(n)[:, None] * m + ids[:, :take]).ravel()] = 0
    rows = np.arange(n)
    step = min(STEP, beam)
    while len(rows):
        open_ = np.where(done[rows], np.inf, dist[rows])
        at = np.argpartition(open_, step - 1, axis=1)[:, :step]
        good = np.isfinite(np.take_along_axis(open_, at, axis=1))
        live = good.any(axis=1)
        rows, at, good = rows[live], at[live], good[live]
        if not len(rows):
            break
        chosen = np.take_along_axis(ids[rows], at, axis=1)
        done[rows[:, None], at] = True
        near = np.where(good[:, :, None], graph[np.where(good, chosen, 0)], -1).reshape(len(rows), step * degree)
        key = rows[:, None] * m + near
        r, c = np.nonzero((near >= 0) & (stamp[key] < 0))
        key, place = key[r, c], np.arange(len(r), dtype=np.int32)
        stamp[key] = place
        once = stamp[key] == place
        r, c = r[once], c[once]
        met = near[r, c]
        d = np.full(near.shape, np.inf, np.float32)
        d[r, c] = np.maximum(norms[met] - 2 * np.einsum("ij,ij->i", v[met], q[rows[r]]) + own[rows[r]], 0)
        all_d = np.concatenate((dist[rows], d), axis=1)
        order = np.argpartition(all_d, beam - 1, axis=1)[:, :beam]
        kept = np.take_along_axis(all_d, order, axis=1)
        ids[rows] = np.where(np.isfinite(kept), np.take_along_axis(np.concatenate((ids[rows], near), axis=1), order, axis=1), -1)
        dist[rows] = kept
        done[rows] = np.take_along_axis(np.concatenate((done[rows], ~np.isfinite(d)), axis=1), order, axis=1)
    return ids, dist


def prune(v: np.ndarray, norms: np.ndarray, points: np.ndarray, ids: np.ndarray, dist: np.ndarray, degree: int, relaxed: float) -> np.ndarray:
    """Each point's diverse neighbours among its candidates ids (-1: none), distinct in a row, at distances dist."""
    order = np.argsort(dist, axis=1, kind="stable")
    ids, dist = np.take_along_axis(ids, order, axis=1), np.take_along_axis(dist, order, axis=1)
    alive = (ids >= 0) & (ids != points[:, None])
    near = v[ids]
    between = norms[ids][:, :, None] + norms[ids][:, None, :] - 2 * np.matmul(near, near.transpose(0, 2, 1))
    out = np.full((len(points), degree), -1, np.int32)
    every = np.arange(len(points))
    for k in range(degree):
        first = alive.argmax(axis=1)
        has = alive[every, first]
        if not has.any():
            break
        out[:, k] = np.where(has, ids[every, first], -1)
        alive &= ~has[:, None] | (relaxed * relaxed * between[every, first] > dist)
        alive[every, first] = False
    return out


def build_graph(v: np.ndarray, degree: int = DEGREE, candidates: int = CANDIDATES, relaxed: float = RELAXED, seed: int = 0) -> tuple[np.ndarray, int]:
    """Neighbour lists of distinct float32 points, and the start point."""
    n, norms = len(v), (v * v).sum(axis=1)
    start = int(((v - v.mean(axis=0)) ** 2).sum(axis=1).argmin())
    graph = np.full((n, degree), -1, np.int32)
    if n == 1:
        return graph, start
    short, most = degree - 2, min(candidates, n - 1)
    for s in range(0, n, BATCH):
        p = np.arange(s, min(s + BATCH, n))
        d = norms + norms[p][:, None] - 2 * (v[p] @ v.T)
        d[np.arange(len(p)), p] = np.inf
        ids = np.argpartition(d, most - 1, axis=1)[:, :most]
        graph[p, :short] = prune(v, norms, p, ids, np.maximum(np.take_along_axis(d, ids, axis=1), 0), short, relaxed)
    src, dst = np.repeat(np.arange(n), short), graph[:, :short].ravel()
    src, dst = src[dst >= 0], dst[dst >= 0]
    new = ~np.isin(dst.astype(np.int64) * n + src, src.astype(np.int64) * n + dst)  # not mirrored yet
    src, dst = src[new], dst[new]
    d = np.concatenate([norms[src[s : s + 65536]] - 2 * np.einsum("ij,ij->i", v[src[s : s + 65536]], v[dst[s : s + 65536]]) for s in range(0, len(src), 65536)] or [np.zeros(0, np.float32)])
    by = np.lexsort((src, d, dst))
    src, dst = src[by], dst[by]
    place = np.arange(len(dst)) - np.searchsorted(dst, dst)
    src, dst, place = src[place < candidates], dst[place < candidates], place[place < candidates]
    for s in range(0, n, BATCH):
        p = np.arange(s, min(s + BATCH, n))
        lo, hi = np.searchsorted(dst, [s, s + len(p)])
        more = np.full((len(p), candidates), -1)
        more[dst[lo:hi] - s, place[lo:hi]] = src[lo:hi]
        lists = np.concatenate((graph[p, :short], more), axis=1)
        over = (lists >= 0).sum(axis=1) > short
        graph[p[~over], :short] = -np.sort(-lists[~over], axis=1)[:, :short]
        if over.any():
            graph[p[over], :short] = prune(v, norms, p[over], lists[over], _distances(v, norms, v[p[over]], lists[over]), short, relaxed)
    rng = np.random.default_rng(seed)
    for c in range(short, degree):
        cycle = rng.permutation(n)
        to = np.empty(n, np.int32)
        to[cycle] = np.roll(cycle, -1)
        graph[:, c] = np.where((graph[:, :c] == to[:, None]).any(axis=1), -1, to)
    return graph, start


def walkable(v: np.ndarray, middle: np.ndarray, scale: float) -> np.ndarray:
    """Doubles as the single-precision vectors that a shard's graph is built of and walked with."""
    return np.clip((v - middle) / scale, -1e15, 1e15).astype(np.float32)


def distances(v: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Euclidean distances in double precision, of finite vectors of any size."""
    with np.errstate(over="ignore"):
        d = np.sqrt(((v - q) ** 2).sum(axis=1))
    for k in np.flatnonzero(~np.isfinite(d)):
        half = v[k] / 2 - q / 2
        top = np.abs(half).max()
        d[k] = 2 * top * np.sqrt(((half / top) ** 2).sum())
    return d


def usable(vectors: DataFrame, vec_id: str, vector: str) -> DataFrame:
    """vec_id and vec of the rows that take part: no null, non-finite or all-zero vectors.  Floats stay floats: they are exact in half the room."""
    v = F.col(vector)
    if vectors.schema[vector].dataType.simpleString() != "array<float>":
        v = v.cast("array<double>")
    ok = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    return vectors.where(F.col(vec_id).isNotNull() & F.coalesce(ok, F.lit(False))).select(F.col(vec_id).cast("long").alias("vec_id"), v.alias("vec"))


def _points(rows: DataFrame, k: int) -> DataFrame:
    """vec, ids (the smallest k + 1) and dim of the distinct vectors."""
    part = rows.groupBy("vec", F.pmod(F.xxhash64("vec_id"), F.lit(SALTS)).alias("salt")).agg(F.slice(F.sort_array(F.collect_list("vec_id")), 1, k + 1).alias("ids"))
    points = part.groupBy("vec").agg(F.slice(F.sort_array(F.flatten(F.collect_list("ids"))), 1, k + 1).alias("ids"))
    return points.withColumn("dim", F.size("vec"))


def _nearest_pivots(v: np.ndarray, pivots: np.ndarray, most: int) -> np.ndarray:
    """The most nearest pivots of each row."""
    with np.errstate(over="ignore", invalid="ignore"):
        d = np.nan_to_num((pivots * pivots).sum(axis=1) - 2 * (v @ pivots.T), nan=np.inf)
    return np.argpartition(d, most - 1, axis=1)[:, :most] if most < len(pivots) else np.broadcast_to(np.arange(len(pivots)), d.shape)


def probes(pivots: int) -> int:
    """Cells that a query visits: enough for vectors without any clusters, all of them up to some 27 pivots."""
    return min(pivots, math.ceil(3.5 * pivots**0.62))


def placed(rows: DataFrame, pivots: dict[int, np.ndarray], every: bool) -> DataFrame:
    """rows (with vec and dim) and the cell of the nearest pivot, or a row for each cell that a query visits; cell 0 where no pivot has that many dimensions."""
    names = [c for c in rows.columns if c != "dim"]

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            dims = batch.column(batch.schema.get_field_index("dim")).to_numpy()
            for dim in np.unique(dims):
                where = np.flatnonzero(dims == dim)
                for s in range(0, len(where), BATCH):
                    some = batch.take(pa.array(where[s : s + BATCH]))
                    cells = np.zeros((some.num_rows, 1), int)
                    if dim in pivots:
                        vec = some.column(some.schema.get_field_index("vec"))
                        v = vec.flatten().to_numpy().reshape(some.num_rows, dim).astype(float)
                        cells = _nearest_pivots(v, pivots[dim], probes(len(pivots[dim])) if every else 1)
                    some = some.take(pa.array(np.repeat(np.arange(some.num_rows), cells.shape[1])))
                    yield pa.record_batch([*(some.column(some.schema.get_field_index(c)) for c in names), some.column(some.schema.get_field_index("dim")), pa.array(cells.ravel().astype(np.int32))], names=[*names, "dim", "cell"])

    fields = [f"{f.name} {f.dataType.simpleString()}" for f in rows.select(*names).schema]
    return rows.select(*names, "dim").mapInArrow(deal, ", ".join([*fields, "dim int", "cell int"]))


def _shard(pdf: pd.DataFrame) -> dict:
    """A shard's distinct points, the ids at each, the graph and its start, of rows (vec, ids)."""
    kept = np.stack(pdf.vec.to_numpy())
    order = np.lexsort(kept.T[::-1])  # the same points give the same graph in whatever order they come
    kept, ids = kept[order], [pdf.ids.iloc[o] for o in order]
    v = kept.astype(float)
    middle = (v / len(v)).sum(axis=0)
    with np.errstate(over="ignore"):
        scale = float(min(max(np.median(np.abs(v - middle)), np.abs(v - middle).max() / 1e12, 1e-300), 1e300))
    graph, start = build_graph(walkable(v, middle, scale))
    return {"dim": kept.shape[1], "points": kept.tobytes(), "middle": middle.tobytes(), "scale": scale, "ids": np.concatenate(ids).astype("<i8").tobytes(), "counts": np.array([len(i) for i in ids], "<i4").tobytes(), "graph": graph.tobytes(), "start": start}


def build_index(rows: DataFrame, shards: int, k: int = K) -> DataFrame:
    """An index of all rows dealt to shards by hash, a row per shard.  Such rows are large: read back from files, they want small batches of the reader."""
    ship(rows.sparkSession)
    points = _points(rows, k).withColumn("cell", F.lit(0)).withColumn("sub", F.pmod(F.xxhash64("vec"), F.lit(shards)).cast("int"))

    def build(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({c: [v] for c, v in ({"cell": 0, "sub": int(pdf["sub"].iloc[0])} | _shard(pdf)).items()})

    return points.groupBy("dim", "cell", "sub").applyInPandas(build, "cell int, sub int, dim int, points binary, middle binary, scale double, ids binary, counts binary, graph binary, start int")


def _found(index: DataFrame, asked: DataFrame, k: int, beam: int) -> DataFrame:
    """query_id, rank, vec_id, score: index and asked (vec_id, vec) meet by dim, cell, sub and part, the best of all shards are kept.

    index is build_index()'s, or the points (vec, ids) themselves, whose graphs are then built where they are searched.
    """
    ship(asked.sparkSession)
    keys, built = ["dim", "cell", "sub", "part"], "graph" in index.columns

    def run(shard: pd.DataFrame, queries: pd.DataFrame) -> pd.DataFrame:
        out: list[list] = [[np.zeros(0, int)], [np.zeros(0, int)], [np.zeros(0)]]
        if len(shard) and len(queries):
            row = shard.iloc[0] if built else _shard(shard)
            counts, ids, middle, scale = np.frombuffer(row["counts"], "<i4"), np.frombuffer(row["ids"], "<i8"), np.frombuffer(row["middle"]), row["scale"]
            v = np.frombuffer(row["points"], "<f4" if len(row["points"]) == 4 * len(counts) * row["dim"] else "<f8").reshape(len(counts), row["dim"])
            graph = np.frombuffer(row["graph"], np.int32).reshape(len(v), -1)
            ends = np.cumsum(counts)
            q_ids = queries.q_vec_id.to_numpy("<i8")
            small = walkable(v.astype(float), middle, scale)
            norms = (small * small).sum(axis=1)
            begin = entries(len(v), row["start"])
            for s in range(0, len(q_ids), BATCH):
                q = np.stack(queries.q_vec.iloc[s : s + BATCH].to_numpy()).astype(float)
                found, _ = beam_search(small, norms, graph, begin, walkable(q, middle, scale), beam)
                for own_id, own_q, near in zip(q_ids[s : s + BATCH], q, found, strict=True):
                    near = near[near >= 0]
                    exact = distances(v[near].astype(float), own_q)
                    members = [ids[ends[p] - counts[p] : ends[p]] for p in near]
                    got, score = np.concatenate(members), np.repeat(exact, counts[near])
                    own = np.flatnonzero((got == own_id) & (score == 0))[:1]
                    got, score = np.delete(got, own), np.delete(score, own)
                    best = np.lexsort((got, score))[:k]
                    out[0].append(np.full(len(best), own_id))
                    out[1].append(got[best])
                    out[2].append(score[best])
        return pd.DataFrame({"query_id": np.concatenate(out[0]), "vec_id": np.concatenate(out[1]), "score": np.concatenate(out[2])})

    asked = asked.select(*(F.col(c).alias(f"q_{c}") for c in [*keys, "vec_id", "vec"]))  # both sides may come from the same rows
    found = index.groupBy(*keys).cogroup(asked.groupBy(*(f"q_{c}" for c in keys))).applyInPandas(run, "query_id long, vec_id long, score double")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _each(n: str | int) -> F.Column:
    return F.explode(F.sequence(F.lit(0), (F.col(n) if isinstance(n, str) else F.lit(n)).cast("int") - 1))


def search(index: DataFrame, queries: DataFrame, shards: int, k: int = K, beam: int = QUERY_BEAM) -> DataFrame:
    """query_id, rank, vec_id, score for queries (vec_id, vec) against build_index()'s shards: the k nearest found, ties to smaller ids, a query's own row left out."""
    asked = queries.select("vec_id", "vec", F.size("vec").alias("dim"), F.lit(0).alias("cell"), F.lit(0).alias("part"))
    return _found(index.withColumn("part", F.lit(0)), asked.withColumn("sub", _each(shards)), k, beam)


def sampled_pivots(rows: DataFrame, n: int, dim: int) -> dict[int, np.ndarray]:
    """Pivots by their number of dimensions: distinct vectors drawn by hash, about n / POINTS_PER_PIVOT and never more than PIVOTS or PIVOT_BYTES."""
    most = max(1, min(PIVOTS, PIVOT_BYTES // (8 * dim)))
    wanted = min(most * 9 // 10, n // POINTS_PER_PIVOT)  # a tenth spare, as the draw gives a few more or less
    drawn = rows.where(F.pmod(F.xxhash64("vec", F.lit(1)), F.lit(n)) < wanted).select("vec").distinct().limit(most).toArrow().column("vec")
    by: dict[int, list] = {}
    for chunk in drawn.chunks:
        flat, ends = chunk.flatten().to_numpy(), np.concatenate(([0], np.cumsum(chunk.value_lengths().to_numpy())))
        for a, b in zip(ends[:-1], ends[1:], strict=True):
            by.setdefault(int(b - a), []).append(flat[a:b].astype(float))
    return {d: np.stack(sorted(p, key=lambda x: x.tolist())) for d, p in by.items()}


def nearest(vectors: DataFrame, every: int = 100, k: int = K, vec_id: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """The k nearest rows found for each row whose id is divisible by every.

    Vectors that are null, all zero or hold null or non-finite numbers take no part, nor do
    rows without an id; vectors of different length are never compared.  With fewer than k
    other rows all are returned; an empty table gives no rows.
    """
    spark = vectors.sparkSession
    ship(spark)
    rows = usable(vectors, vec_id, vector)
    size = rows.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.max(F.size("vec")), F.lit(1)).alias("dim")).first()
    routed = size.n > LEAST_SHARDS * POINTS_PER_SHARD
    pivots = sampled_pivots(rows, size.n, size.dim) if routed else {}
    queries = rows.where(F.pmod("vec_id", F.lit(every)) == 0).withColumn("dim", F.size("vec"))
    points = _points(rows, k)
    asked = queries
    if routed:
        points, asked = written(placed(points, pivots, False), workspace(spark)), placed(queries, pivots, True)
        loads = asked.groupBy("dim", "cell").agg(F.count(F.lit(1)).alias("q"))
        cells = points.groupBy("dim", "cell").agg(F.count(F.lit(1)).alias("p")).join(loads, ["dim", "cell"], "left")
        least = [(d, c, -(-p // POINTS_PER_SHARD), max(1, -(-(q or 0) // QUERIES_PER_BLOCK))) for d, c, p, q in cells.collect()]
    else:
        points, asked = points.withColumn("cell", F.lit(0)), queries.withColumn("cell", F.lit(0))
        dims = [(r.dim, r.q) for r in queries.groupBy("dim").agg(F.count(F.lit(1)).alias("q")).collect()]
        least = [(d, 0, LEAST_SHARDS, -(-q // QUERIES_PER_BLOCK)) for d, q in dims]  # vectors that no query can meet are left out
    plan = F.broadcast(spark.createDataFrame(least, "dim int, cell int, subs int, parts int"))
    keys = ["dim", "cell"]
    points = points.join(plan, keys).withColumn("sub", F.pmod(F.xxhash64("vec"), F.col("subs")).cast("int")).withColumn("part", _each("parts"))
    asked = asked.join(plan, keys).withColumn("part", F.pmod(F.xxhash64("vec_id"), F.col("parts")).cast("int")).withColumn("sub", _each("subs"))
    return _found(points.select("dim", "cell", "sub", "part", "vec", "ids"), asked, k, QUERY_BEAM)
