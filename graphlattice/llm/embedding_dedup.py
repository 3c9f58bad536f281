"""Near-duplicate vectors by a robust-pruned flat neighbour graph over overlapping shards.

Build: vectors are normalised; identical ones are folded first.  Centroids are fitted on a bounded sample
(``SAMPLE`` vectors, documented), and every distinct vector is stored in the ``OVERLAP`` nearest clusters.  In each
shard a flat graph is built: every point takes its nearest points and some random ones as candidates, and robust
pruning keeps a candidate only if no kept one is closer to it, by the factor ``ALPHA``, than the point is; edges
are made mutual and pruned again, and a point that the medoid does not reach gets an edge from the nearest that it does.
The adjacency lists of a point from all its shards are united.

Search: every point searches the shards that store it and, as a guest, the next nearest ones, ``PROBES`` clusters in all,
so that pairs whose stores do not meet are found from either side.  From the shard's medoid a greedy beam search
walks to the query's surroundings, all queries of a block in lockstep; then the range expands: every point found within
the threshold opens its own list, until no new one turns up.  A pair counts in the first shard in which its points can
meet, for both of them, once.  Cosines are verified in double precision.  ``audit`` measures recall against brute force for a
query set.

A cluster larger than ``SHARD_LIMIT`` is cut by a hash into blocks, and every point of the cluster searches all of
its blocks.  The queries of a block that it does not store come in groups of at most about ``SHARD_LIMIT``, each with a copy of
the block: a hot cluster costs more groups, not larger ones.  Their number grows with the square of the cluster, as its
true links can.

Defined results: a null vector, one of zero length or with null or non-finite components, or of another length than
most is linked with nothing and is its own component; equal ids are one vector each for links and share the id in
results; vectors of very large or small magnitude are compared like any other; an empty table gives an empty table;
labels and other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphlattice.shipping import ship

from .components import connected_components
from .shared import cut

THRESHOLD = 0.9
SAMPLE = 20_000
SHARD_SIZE = 1500
SHARD_LIMIT = 4000
OVERLAP = 2
PROBES = 6
#: A distinct vector with more rows than this has its result sent to all tasks; there are at most rows / HOT_ROWS of them.
HOT_ROWS = 100_000
DEGREE = 32
ALPHA = 1.2
BEAM = 48


def fit_centroids(sample: np.ndarray, k: int, rounds: int = 6, seed: int = 5) -> np.ndarray:
    """Spherical k-means on normalised rows."""
    rng = np.random.default_rng(seed)
    k = max(1, min(k, len(sample)))
    centres = sample[rng.choice(len(sample), k, replace=False)].copy()
    for _ in range(rounds):
        near = np.concatenate([(sample[i : i + 2048] @ centres.T).argmax(axis=1) for i in range(0, len(sample), 2048)])
        sums = np.zeros_like(centres)
        np.add.at(sums, near, sample)
        norms = np.linalg.norm(sums, axis=1)
        good = norms > 0
        centres[good] = sums[good] / norms[good][:, None]
        centres[~good] = sample[rng.choice(len(sample), int((~good).sum()))]
    return centres


def robust_prune(points: np.ndarray, candidates: np.ndarray, degree: int = DEGREE, alpha: float = ALPHA) -> np.ndarray:
    """For each point i, the kept ones among candidates[i] (row numbers, -1 for none), nearest first.

    All points are pruned in step: keep the nearest candidate left, and strike those it covers.
    """
    n, c = candidates.shape
    kept = np.full((n, degree), -1, dtype=np.int32)
    for first in range(0, n, 512):
        rows = candidates[first : first + 512]
        vectors = points[np.maximum(rows, 0)]
        own = points[first : first + len(rows)]
        far = 2 - 2 * np.einsum("ncd,nd->nc", vectors, own)  # squared distances of unit vectors
        far[rows < 0] = np.inf
        far[rows == np.arange(first, first + len(rows))[:, None]] = np.inf
        between = 2 - 2 * np.matmul(vectors, vectors.transpose(0, 2, 1))
        left = far.copy()
        here = np.arange(len(rows))
        for slot in range(degree):
            best = left.argmin(axis=1)
            ok = np.isfinite(left[here, best])
            if not ok.any():
                break
            kept[first : first + len(rows)][ok, slot] = rows[here, best][ok]
            covered = alpha * alpha * between[here, best] <= far
            left[covered & ok[:, None]] = np.inf
            left[here, best] = np.inf
    return kept


def build_graph(points: np.ndarray, degree: int = DEGREE, alpha: float = ALPHA, pool: int = 48, seed: int = 3) -> np.ndarray:
    """Adjacency (n x degree, -1 padded) of a flat robust-pruned graph over normalised rows."""
    n = len(points)
    if n <= 1:
        return np.full((n, degree), -1, dtype=np.int32)
    rng = np.random.default_rng(seed)
    near = min(pool, n - 1)
    found = np.empty((n, near), dtype=np.int32)
    for i in range(0, n, 1024):
        close = points[i : i + 1024] @ points.T
        close[np.arange(len(close)), np.arange(i, i + len(close))] = -np.inf
        found[i : i + 1024] = np.argpartition(-close, near - 1, axis=1)[:, :near]
    random = rng.integers(0, n, (n, min(8, n))).astype(np.int32)
    kept = robust_prune(points, np.concatenate([found, random], axis=1), degree, alpha)
    # mutual edges: those that point here compete with what is kept
    source, slot = np.nonzero(kept >= 0)
    target = kept[source, slot]
    order = np.argsort(target, kind="stable")
    source, target = source[order], target[order]
    starts = np.searchsorted(target, np.arange(n))
    place = np.arange(len(target)) - starts[target]
    room = place < degree * 2
    back = np.full((n, degree * 2), -1, dtype=np.int32)
    back[target[room], place[room]] = source[room]
    both = np.concatenate([kept, back], axis=1)
    both.sort(axis=1)
    both[:, 1:][both[:, 1:] == both[:, :-1]] = -1
    return _reachable(points, robust_prune(points, both, degree, alpha))


def _reachable(points: np.ndarray, graph: np.ndarray) -> np.ndarray:
    """graph with an edge to every point that the medoid does not reach, from the nearest point that it does."""
    n = len(points)
    seen = np.zeros(n, dtype=bool)
    front = np.array([medoid_of(points)])
    extra: list[tuple[int, int]] = []
    while True:
        while len(front):
            seen[front] = True
            onward = np.unique(graph[front])
            onward = onward[onward >= 0]
            front = onward[~seen[onward]]
        left = np.flatnonzero(~seen)
        if not len(left):
            break
        inside = np.flatnonzero(seen)
        u = left[0]
        extra.append((int(inside[(points[inside] @ points[u]).argmax()]), int(u)))
        front = np.array([u])
    if not extra:
        return graph
    source = np.array([a for a, _ in extra])
    place = np.zeros(n, dtype=int)
    wide = np.full((n, graph.shape[1] + int(np.bincount(source).max())), -1, dtype=graph.dtype)
    wide[:, : graph.shape[1]] = graph
    for a, b in extra:
        wide[a, graph.shape[1] + place[a]] = b
        place[a] += 1
    return wide


def medoid_of(points: np.ndarray) -> int:
    return int((points @ points.mean(axis=0)).argmax())


def range_search(points: np.ndarray, graph: list[np.ndarray] | np.ndarray, queries: np.ndarray, threshold: float = THRESHOLD, beam: int = BEAM, rounds: int = 400) -> list[np.ndarray]:
    """For each query the rows of points found within the threshold.  graph: adjacency lists padded with -1."""
    n = len(points)
    graph = np.asarray(graph)
    if not n:
        return [np.zeros(0, dtype=np.int64) for _ in queries]
    medoid = medoid_of(points)
    out = []
    for first in range(0, len(queries), 256):
        q = queries[first : first + 256]
        m = len(q)
        rows = np.arange(m)
        seen = np.zeros((m, n), dtype=bool)
        ids = np.full((m, beam), -1, dtype=np.int64)
        close = np.full((m, beam), -np.inf)
        opened = np.zeros((m, beam), dtype=bool)
        ids[:, 0] = medoid
        close[:, 0] = q @ points[medoid]
        seen[:, medoid] = True
        in_range = np.zeros((m, n), dtype=bool)
        in_range[:, medoid] = close[:, 0] >= threshold
        for _ in range(rounds):
            waiting = np.where(opened | (ids < 0), -np.inf, close)
            best = waiting.argmax(axis=1)
            active = np.flatnonzero(np.isfinite(waiting[rows, best]))
            if not len(active):
                break
            at = best[active]
            opened[active, at] = True
            fresh = graph[ids[active, at]]
            valid = fresh >= 0
            fresh = np.where(valid, fresh, 0)
            valid &= ~seen[active[:, None], fresh]
            score = np.einsum("mrd,md->mr", points[fresh], q[active])
            score = np.where(valid, score, -np.inf)
            r, c = np.nonzero(valid)
            seen[active[r], fresh[r, c]] = True
            hit = score >= threshold
            r, c = np.nonzero(hit)
            in_range[active[r], fresh[r, c]] = True
            all_ids = np.concatenate([ids[active], np.where(valid, fresh, -1)], axis=1)
            all_close = np.concatenate([close[active], score], axis=1)
            all_open = np.concatenate([opened[active], ~valid], axis=1)
            top = np.argpartition(-all_close, beam - 1, axis=1)[:, :beam]
            pick = np.arange(len(active))[:, None]
            ids[active], close[active], opened[active] = all_ids[pick, top], all_close[pick, top], all_open[pick, top]
        # the range expands: open the lists of all points in range that the beam has not opened
        done = np.zeros((m, n), dtype=bool)
        r, c = np.nonzero(opened & (ids >= 0))
        done[r, ids[r, c]] = True
        while True:
            r, p = np.nonzero(in_range & ~done)
            if not len(r):
                break
            done[r, p] = True
            for block in range(0, len(r), 20_000):
                rb, pb = r[block : block + 20_000], p[block : block + 20_000]
                fresh = graph[pb]
                k, s = np.nonzero((fresh >= 0) & ~seen[rb[:, None], np.maximum(fresh, 0)])
                who, where = rb[k], fresh[k, s]
                seen[who, where] = True
                good = np.einsum("kd,kd->k", points[where], q[who]) >= threshold
                in_range[who[good], where[good]] = True
        out += [np.flatnonzero(x) for x in in_range]
    return out


def _forest(a: np.ndarray, b: np.ndarray) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the given edges."""
    parent: dict[int, int] = {}

    def top(x):
        while parent.setdefault(x, x) != x:
            parent[x] = x = parent[parent[x]]
        return x

    kept = []
    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        p, q = top(x), top(y)
        if p != q:
            parent[max(p, q)] = min(p, q)
            kept.append((x, y))
    return kept


def _unit(vectors) -> np.ndarray:
    """Rows of length one.  Dividing by the largest magnitude first keeps squares from overflowing or vanishing."""
    x = np.array(list(vectors), dtype=np.float64)
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _meeting(mine_stored: np.ndarray, mine_probed: np.ndarray, their_stored: np.ndarray, their_probed: np.ndarray) -> np.ndarray:
    """The first shard of each pair in which one point is stored that the other searches."""
    none = np.iinfo(np.int32).max
    one = np.where((mine_probed[:, :, None] == their_stored[:, None, :]).any(axis=2), mine_probed, none).min(axis=1)
    two = np.where((their_probed[:, :, None] == mine_stored[:, None, :]).any(axis=2), their_probed, none).min(axis=1)
    return np.minimum(one, two)


def _search_block(shard: int, frame: pd.DataFrame, threshold: float, beam: int) -> pd.DataFrame:
    """Links that the queries of one group find in the block's stored points.

    Rows (a, a, links) count links of point a, rows (a, b, 0) are edges of a spanning forest.
    """
    frame = frame.sort_values(["stored", "h", "point"], ascending=[False, True, True], kind="stable").reset_index(drop=True)
    stored, asks = frame["stored"].to_numpy(dtype=bool), frame["asks"].to_numpy(dtype=bool)
    own, asking = frame[stored], frame[asks]
    if not len(own) or not len(asking):
        return pd.DataFrame({"a": [], "b": [], "links": []}, dtype=np.int64)
    x = _unit(frame["v"])
    data, queries = x[stored], x[asks]
    names = own["point"].to_numpy()
    order = np.argsort(names)
    width = max([1, *(len(a) for a in own["nbrs"])])
    graph = np.full((len(own), width), -1, dtype=np.int64)
    for i, a in enumerate(own["nbrs"]):
        a = np.asarray(a, dtype=np.int64)
        at = np.minimum(np.searchsorted(names[order], a), len(names) - 1)
        inside = order[at][names[order][at] == a]
        graph[i, : len(inside)] = inside
    found = range_search(data, graph, queries, threshold, beam)
    asked = asking["point"].to_numpy()
    near = np.concatenate(found).astype(np.int64)
    at = np.repeat(np.arange(len(found)), [len(f) for f in found])
    lists = {n: np.array([list(s) for s in frame[n]], dtype=np.int32) for n in ("stores", "probes")}
    use = np.zeros(len(near), dtype=bool)
    for i in range(0, len(near), 50_000):  # pairs at a time
        j, k = near[i : i + 50_000], at[i : i + 50_000]
        exact = np.einsum("kd,kd->k", data[j], queries[k])
        meet = _meeting(lists["stores"][asks][k], lists["probes"][asks][k], lists["stores"][stored][j], lists["probes"][stored][j])
        use[i : i + 50_000] = (exact >= threshold) & (names[j] != asked[k]) & (meet == shard)
    near, at = near[use], at[use]
    links = np.bincount(at, weights=own["copies"].to_numpy()[near], minlength=len(asking)).astype(np.int64)
    # a guest is not stored in the shard, so what it finds cannot find it here: the link counts for both
    guest = asking["guest"].to_numpy(dtype=bool)[at]
    back = np.bincount(near[guest], weights=asking["copies"].to_numpy()[at[guest]], minlength=len(own)).astype(np.int64)
    forest = _forest(asked[at], names[near])
    a = np.concatenate([asked[links > 0], names[back > 0], np.array([e[0] for e in forest], dtype=np.int64)])
    b = np.concatenate([asked[links > 0], names[back > 0], np.array([e[1] for e in forest], dtype=np.int64)])
    return pd.DataFrame({"a": a, "b": b, "links": np.concatenate([links[links > 0], back[back > 0], np.zeros(len(forest), dtype=np.int64)])})


def near_duplicates(table: DataFrame, threshold: float = THRESHOLD, sample: int = SAMPLE, shard_size: int = SHARD_SIZE, limit: int = SHARD_LIMIT, overlap: int = OVERLAP, probes: int = PROBES, degree: int = DEGREE, beam: int = BEAM, hot_rows: int = HOT_ROWS) -> DataFrame:
    """Per row of table: vec_id, n_links, component_id, kept."""
    spark = table.sparkSession
    ship(table.sparkSession)
    vector = F.col("embedding").cast("array<double>")
    finite = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    rows = table.select("vec_id", vector.alias("v"))
    rows = rows.withColumn("ok", F.coalesce(finite & F.exists("v", lambda x: x != 0), F.lit(False)))
    # fold identical vectors: one point per distinct vector, numbered once by the written table, with the smallest id and the number of rows
    points = rows.where("ok").groupBy("v").agg(F.min("vec_id").alias("first_id"), F.count(F.lit(1)).alias("copies"))
    points = cut(points.withColumn("point", F.monotonically_increasing_id()).withColumn("h", F.xxhash64("v")), "embed-points")
    n = points.count()
    if not n:
        return rows.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    width = F.size("v")
    common = points.groupBy(width.alias("w")).count().orderBy(F.desc("count"), "w").first()["w"]
    points = points.where(width == common)
    below = min(1.0, 1.2 * sample / n)
    chosen = points.where(F.pmod(F.xxhash64(F.lit("sample"), "h"), F.lit(1 << 30)) < int(below * (1 << 30))).select("v", "h").orderBy("h").limit(sample)
    drawn = chosen.toArrow().column("v")  # at most `sample` vectors
    centres = fit_centroids(_unit(drawn.to_pylist()), -(-n // shard_size)) if len(drawn) else _unit([[1.0] * common])
    held = spark.sparkContext.broadcast(centres)

    def assign(frames):
        centres = held.value
        for frame in frames:
            if not len(frame):
                continue
            k, more = min(overlap, len(centres)), min(max(probes, overlap), len(centres))
            x, stores, asks = _unit(frame["v"]), [], []
            for i in range(0, len(x), 1024):
                close = x[i : i + 1024] @ centres.T
                near = np.argpartition(-close, more - 1, axis=1)[:, :more]
                near = np.take_along_axis(near, np.argsort(-np.take_along_axis(close, near, axis=1), axis=1, kind="stable"), axis=1)
                stores.append(np.sort(near[:, :k], axis=1))
                asks.append(np.sort(near, axis=1))
            yield frame[["point", "h", "v", "copies"]].assign(stores=list(np.concatenate(stores).astype(np.int32)), probes=list(np.concatenate(asks).astype(np.int32)))

    placed = cut(points.select("point", "h", "v", "copies").mapInPandas(assign, "point long, h long, v array<double>, copies long, stores array<int>, probes array<int>"), "embed-placed")
    members = placed.select("point", "h", "v", "copies", "stores", "probes", F.explode("stores").alias("shard"))
    sizes = members.groupBy("shard").agg(F.ceil(F.count(F.lit(1)) / F.lit(limit)).cast("int").alias("blocks"))  # a row per centroid
    asking = placed.select(F.explode("probes").alias("shard")).groupBy("shard").agg(F.ceil(F.count(F.lit(1)) / F.lit(limit)).cast("int").alias("chunks"))
    sizes = F.broadcast(cut(asking.join(sizes, "shard"), "embed-sizes"))  # a row per centroid
    block = F.pmod(F.xxhash64("h"), F.col("blocks")).cast("int")
    members = members.join(sizes, "shard").withColumn("block", block)

    def build(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["h", "point"])
        graph = build_graph(_unit(frame["v"]), degree)
        names = frame["point"].to_numpy()
        return pd.DataFrame({"point": names, "nbrs": [names[g[g >= 0]] for g in graph]})

    lists = members.select("shard", "block", "point", "h", "v").groupBy("shard", "block").applyInPandas(build, "point long, nbrs array<long>")
    # a point is in at most `overlap` shards, so its united list has at most overlap * DEGREE entries
    union = cut(lists.groupBy("point").agg(F.array_distinct(F.flatten(F.collect_list("nbrs"))).alias("nbrs")), "embed-graph")
    columns = ["shard", "block", "chunk", "point", "h", "v", "copies", "stores", "probes", "nbrs", "stored", "asks", "guest"]
    # a block's points stand in each of its groups of queries, and search in the first
    data = members.join(union, "point").withColumn("chunk", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    data = data.withColumn("stored", F.lit(True)).withColumn("asks", F.col("chunk") == 0).withColumn("guest", F.lit(False)).select(*columns)
    # others search it in groups: points of the cluster's other blocks, and guests from elsewhere
    others = placed.select("point", "h", "v", "copies", "stores", "probes", F.explode("probes").alias("shard")).join(sizes, "shard").withColumn("guest", ~F.array_contains("stores", F.col("shard")))
    others = others.withColumn("own", F.when(F.col("guest"), -1).otherwise(block)).withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).where("own <> block")
    others = others.withColumn("chunk", F.pmod(F.xxhash64("h", F.lit("chunk")), F.col("chunks")).cast("int"))
    others = others.withColumn("nbrs", F.array().cast("array<long>")).withColumn("stored", F.lit(False)).withColumn("asks", F.lit(True)).select(*columns)

    def search(frame: pd.DataFrame) -> pd.DataFrame:
        return _search_block(int(frame["shard"].iloc[0]), frame, threshold, beam)

    found = cut(data.unionByName(others).groupBy("shard", "block", "chunk").applyInPandas(search, "a long, b long, links long"), "embed-links")
    linked = found.where("links > 0").groupBy("a").agg(F.sum("links").alias("links"))
    roots = connected_components(found.where("links = 0").select("a", "b"))
    named = points.join(linked.withColumnRenamed("a", "point"), "point", "left").join(roots.withColumnRenamed("node", "point"), "point", "left")
    named = named.withColumn("root", F.coalesce("root", "point"))
    smallest = named.groupBy("root").agg(F.min("first_id").alias("component_id"))
    named = named.join(smallest, "root").select(F.col("v").alias("pv"), "copies", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).cast("long").alias("links"), "component_id")
    named = cut(named, "embed-named")
    folded = rows.where("ok").select("vec_id", "v")
    answer = ["vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id")]
    # rows of a vector that very many share meet its one result where they are
    hot = named.where(F.col("copies") > hot_rows)
    good = folded.join(F.broadcast(hot), folded["v"] == hot["pv"]).select(*answer)
    rare = folded.join(F.broadcast(hot.select(F.col("pv").alias("v"))), "v", "left_anti")
    rest = named.where(F.col("copies") <= hot_rows)
    good = good.unionByName(rare.join(rest, rare["v"] == rest["pv"], "left").select(*answer))
    bad = rows.where(~F.col("ok")).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return good.unionByName(bad).withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


def brute_force_links(table: DataFrame, queries: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(vec_id, n_links) of a query set against all rows, in blocks: what ``audit`` compares with.

    The queries, a stated and bounded set, are sent to all tasks; the table is read once.
    """
    ship(table.sparkSession)
    asked = queries.select("vec_id", "embedding").toPandas()
    ids, x = asked["vec_id"].to_numpy(), _unit(asked["embedding"])
    held = table.sparkSession.sparkContext.broadcast((ids, x))

    def run(frames):
        ids, x = held.value
        for frame in frames:
            if len(frame):
                close = x @ _unit(frame["embedding"]).T >= threshold
                close &= ids[:, None] != frame["vec_id"].to_numpy()[None, :]
                yield pd.DataFrame({"vec_id": ids, "n_links": close.sum(axis=1)})

    return table.select("vec_id", "embedding").mapInPandas(run, "vec_id long, n_links long").groupBy("vec_id").agg(F.sum("n_links").alias("n_links"))


def audit(table: DataFrame, result: DataFrame, queries: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """One row: links of the query set by brute force, those found, and the recall."""
    truth = brute_force_links(table, queries, threshold).withColumnRenamed("n_links", "true_links")
    both = truth.join(result.select("vec_id", "n_links"), "vec_id")
    return both.agg(F.sum("true_links").alias("true_links"), F.sum("n_links").alias("found_links")).withColumn(
        "recall", F.when(F.col("true_links") > 0, F.col("found_links") / F.col("true_links")).otherwise(1.0)
    )
