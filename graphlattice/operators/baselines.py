"""The methods that the class-first miner is compared with."""

from __future__ import annotations

import json
import time

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import GraphDb
from ..shipping import ship
from ..storage import cut
from ..taxonomy import Taxonomy, sendable
from . import growth
from .class_first import NONE, Enhancements, RunStats, global_label_support, mine as class_first, render
from .walkcode import automorphisms, edges_of, labels_of, smallest_code

MAX_PATTERNS = 500_000


def _patterns(found: dict[tuple, int], tax: Taxonomy, n_graphs: int) -> DataFrame:
    """PatternSet of canonical codes over taxonomy labels with their counts."""
    spark = tax.spark
    codes = dict(enumerate(sorted(found)))
    vectors = spark.createDataFrame([(cid, labels_of(c), found[c]) for cid, c in codes.items()], "cid int, vec array<int>, support_cnt long")
    return render(vectors, codes, tax, n_graphs)


def exact(db: GraphDb, tax: Taxonomy, eps: float, max_edges: int | None = None) -> tuple[DataFrame, RunStats]:
    """The ordinary miner on original labels: it knows nothing of the taxonomy."""
    at, m = time.perf_counter(), db.min_count(eps)
    vertices = db.vertices.select("graph_id", "vid", F.col("label").alias("mine"), F.col("label").alias("orig"))
    levels, stats = growth.mine(growth.half_edges(vertices, db.edges, db.directed), m, max_edges)
    found = {c: level.counts[cid] for level in levels for cid, c in level.codes.items()}
    run = RunStats("exact", {"classes": len(found), "pattern_count": len(found), "scans": stats.scans})
    patterns = cut(_patterns(found, tax, db.n_graphs), "patterns")
    run.add(total_s=time.perf_counter() - at)
    return patterns, run


def _generalised_vertices(db: GraphDb, tax: Taxonomy, m: int) -> DataFrame:
    """Every vertex once per frequent ancestor of its label."""
    frequent = global_label_support(db.vertices, tax).where(F.col("n_graphs") >= m).select(F.col("label_id").alias("anc"))
    up = tax.closure().select("label", "anc").join(frequent, "anc", "left_semi")
    return db.vertices.join(sendable(tax, up), "label").select("graph_id", "vid", F.col("anc").alias("mine"), F.col("label").alias("orig"))


#: Up to so many codes the over-general are told on the driver.
FEW_CODES = 5_000


def _above(code: tuple, parents: dict[int, list[int]]):
    """The codes with one label generalised by one step."""
    labels, edges = labels_of(code), tuple(edges_of(code))
    for k, label in enumerate(labels):
        for p in parents.get(label, ()):
            yield smallest_code((*labels[:k], p, *labels[k + 1 :]), edges)


def overgeneral_codes(found: dict[tuple, int], parents: dict[int, list[int]], spark=None) -> set[tuple]:
    """Codes with a one-label specialisation of equal support, by generalising every code once; many of them on the workers."""
    if spark is None or len(found) <= FEW_CODES:
        return {above for code, n in found.items() for above in _above(code, parents) if found.get(above) == n}
    ship(spark)
    held = spark.sparkContext.broadcast(parents)
    table = spark.createDataFrame([(_text(c), n) for c, n in found.items()], "code string, n long")

    def run(frames):
        for frame in frames:
            rows = [(_text(a), n) for c, n in zip(frame["code"], frame["n"], strict=True) for a in _above(_parsed(c), held.value)]
            yield pd.DataFrame(rows, columns=["code", "n"])

    general = table.repartition(max(8, len(found) // FEW_CODES)).mapInPandas(run, "code string, n long").distinct()
    return {_parsed(r["code"]) for r in table.join(general, ["code", "n"], "left_semi").select("code").collect()}  # at most the codes


def _text(code: tuple) -> str:
    return json.dumps(code, separators=(",", ":"))


def _parsed(text: str) -> tuple:
    return tuple((i, j, li, tuple(e), lj) for i, j, li, e, lj in json.loads(text))


def naive(db: GraphDb, tax: Taxonomy, eps: float, max_edges: int | None = None, row_budget: int | None = None) -> tuple[DataFrame, RunStats]:
    """Generalise, then filter: an ordinary miner over vertices that carry all their ancestors, so every generalised
    pattern is matched and counted by itself; over-general patterns are removed at the end."""
    at, m = time.perf_counter(), db.min_count(eps)
    tax = tax.unify_roots()
    levels, stats = growth.mine(growth.half_edges(cut(_generalised_vertices(db, tax, m), "generalised"), db.edges, db.directed), m, max_edges, max_classes=MAX_PATTERNS, row_budget=row_budget)
    found = {c: level.counts[cid] for level in levels for cid, c in level.codes.items()}
    tests = sum(level.embeddings.count() for level in levels)
    gone = overgeneral_codes(found, tax.local_parents(), tax.spark)
    kept = {c: n for c, n in found.items() if c not in gone}
    patterns = cut(_patterns(kept, tax, db.n_graphs), "patterns")
    run = RunStats("naive", {"vectors": len(found), "iso_tests": tests, "scans": stats.scans, "budget_exceeded": stats.budget_exceeded, "pattern_count": patterns.count()})
    run.add(overgeneral=len(found) - len(kept), total_s=time.perf_counter() - at)
    return patterns, run


def frequent_generalised(db: GraphDb, tax: Taxonomy, eps: float, max_edges: int | None = None) -> tuple[DataFrame, RunStats]:
    """Every frequent generalised pattern, over-general ones included."""
    m = db.min_count(eps)
    tax = tax.unify_roots()
    levels, stats = growth.mine(growth.half_edges(cut(_generalised_vertices(db, tax, m), "generalised"), db.edges, db.directed), m, max_edges, max_classes=MAX_PATTERNS)
    found = {c: level.counts[cid] for level in levels for cid, c in level.codes.items()}
    return _patterns(found, tax, db.n_graphs), RunStats("frequent_generalised", {"pattern_count": len(found), "scans": stats.scans})


def plain(db: GraphDb, tax: Taxonomy, eps: float, max_edges: int | None = None) -> tuple[DataFrame, RunStats]:
    """The class-first miner without any of its efficiency measures."""
    return class_first(db, tax, eps, NONE, max_edges)


def uncut(db: GraphDb, tax: Taxonomy, eps: float, max_edges: int | None = None, **options) -> tuple[DataFrame, RunStats]:
    """The class-first miner that only stops below infrequent vectors.  Over taxonomies of thousands of labels ``plain``, which
    does not even do that, makes every vector that occurs at all, and does not end in useful time."""
    return class_first(db, tax, eps, Enhancements(True, False, False, False, False), max_edges, **options)


# -- level-join -----------------------------------------------------------------------------------------


def _connected(used, edges) -> bool:
    seen, todo = {used[0]}, [used[0]]
    while todo:
        x = todo.pop()
        for i, j, *_ in edges:
            for a, b in ((i, j), (j, i)):
                if a == x and b not in seen:
                    seen.add(b)
                    todo.append(b)
    return len(seen) == len(used)


def _without_one(code: tuple):
    """(edge, labels, edges, vertices) for each edge whose removal leaves a connected part: that part and its vertices."""
    labels, edges = labels_of(code), edges_of(code)
    for k, edge in enumerate(edges):
        rest = edges[:k] + edges[k + 1 :]
        used = sorted({x for i, j, *_ in rest for x in (i, j)})
        if rest and _connected(used, rest):
            place = {v: n for n, v in enumerate(used)}
            yield edge, tuple(labels[v] for v in used), tuple((place[i], place[j], el, d) for i, j, el, d in rest), used
        elif not rest:
            for v in dict.fromkeys(edge[:2]):
                yield edge, (labels[v],), (), [v]


def _ordered(labels: tuple, edges: tuple) -> tuple[tuple, list[int]]:
    """The canonical code of a graph, and which of its vertices stands at each position of the code."""
    if not edges:
        return ((0, 0, labels[0], (0, 0), labels[0]),), [0]  # a vertex alone
    code = smallest_code(labels, edges)
    want_labels, want = labels_of(code), {_shape(*e) for e in edges_of(code)}

    def grow(image: list[int]) -> list[int] | None:
        k = len(image)
        if k == len(labels):
            return image
        for x in range(len(labels)):
            if x in image or labels[x] != want_labels[k]:
                continue
            back = {v: p for p, v in enumerate([*image, x])}
            if all(_shape(back[i], back[j], el, d) in want for i, j, el, d in edges if x in (i, j) and i in back and j in back) and (got := grow([*image, x])):
                return got
        return None

    return code, grow([])


def _shape(i: int, j: int, el: int, d: int) -> tuple:
    return (i, j, el, 1) if d else (min(i, j), max(i, j), el, 0)


def _cores(code: tuple) -> set[tuple[str, str]]:
    """(core, attachment) of a pattern: what is left without one edge, and that edge in terms of the core's positions, -1
    and its label standing for a vertex that the core lacks; under every symmetry of the core."""
    labels = labels_of(code)
    out = set()
    for (i, j, el, d), part_labels, part_edges, used in _without_one(code):
        core, order = _ordered(part_labels, part_edges)
        position = {used[v]: k for k, v in enumerate(order)}
        new = next((labels[v] for v in (i, j) if v not in position), -1)
        for perm in automorphisms(core) if part_edges else [(0,)]:
            spot = {v: perm[k] for v, k in position.items()}
            out.add((_text(core), json.dumps([*_shape(spot.get(i, -1), spot.get(j, -1), el, d), new])))
    return out


def _united(core: tuple, one: list, two: list) -> set[tuple]:
    """The patterns that a core and two attachments make: vertices that both add are different ones, or the same."""
    alone = core[0][0] == core[0][1]
    labels, edges = ([core[0][2]], []) if alone else (list(labels_of(core)), list(edges_of(core)))
    n, out = len(labels), set()

    def edge(a, vertex):
        i, j, el, d = a[:4]
        return _shape(vertex if i < 0 else i, vertex if j < 0 else j, el, d)

    fresh = [a[4] >= 0 for a in (one, two)]
    for second in ([n, n + 1] if all(fresh) and one[4] == two[4] else [n + 1] if all(fresh) else [n]):
        more = [one[4]] if fresh[0] else []
        if fresh[1] and second == n + len(more):
            more.append(two[4])
        whole = {_shape(*e) for e in edges} | {edge(one, n), edge(two, second)}
        if len(whole) == len(edges) + 2:
            out.add(smallest_code((*labels, *more), tuple(sorted(whole))))
    return out


def _grown_from(code: tuple) -> tuple[list[str], tuple]:
    """All patterns with an edge less, and how the first of them grows to this one: (parent, position, position reached, fresh,
    direction, edge label, its end's labels, the place of each vertex of this code in parent and new vertex)."""
    labels = labels_of(code)
    parents, best = [], None
    for (i, j, el, d), part_labels, part_edges, used in _without_one(code):
        parent, order = _ordered(part_labels, part_edges)
        parents.append(_text(parent))
        if best is None or parents[-1] < best[0]:
            spot = {used[v]: k for k, v in enumerate(order)}
            a, b, way = (i, j, 1 if d else 0) if i in spot else (j, i, 2 if d else 0)
            fresh = b not in spot
            spot.setdefault(b, len(order))
            best = (parents[-1], spot[a], spot[b], fresh, way, el, labels[a], labels[b], [spot[v] for v in range(len(labels))])
    return parents, best


def joined_candidates(spark, frequent: list[tuple], limit: int = MAX_PATTERNS) -> dict[tuple, tuple]:
    """Candidates with one edge more: {code: (parent code, position, reached, fresh, direction, edge label, labels, places)}.

    The level's table is joined with itself on the core that two patterns share; a candidate is kept if all its connected
    patterns with an edge less are in the level.  Codes stay on the workers until they have passed.
    """
    ship(spark)
    level = spark.createDataFrame([(_text(c),) for c in frequent], "code string").repartition(max(8, len(frequent) // 1000))

    def cores(frames):
        for frame in frames:
            yield pd.DataFrame(sorted({x for c in frame["code"] for x in _cores(_parsed(c))}), columns=["core", "attach"])

    def unite(frames):
        for frame in frames:
            made = {c for core, a, b in zip(frame["core"], frame["attach"], frame["other"], strict=True) for c in _united(_parsed(core), json.loads(a), json.loads(b))}
            yield pd.DataFrame({"code": sorted(map(_text, made))}, dtype=object)

    def subs(frames):
        for frame in frames:
            yield pd.DataFrame([(c, s) for c in frame["code"] for s in set(_grown_from(_parsed(c))[0])], columns=["code", "sub"])

    def plans(frames):
        for frame in frames:
            yield pd.DataFrame([(c, *_grown_from(_parsed(c))[1]) for c in frame["code"]], columns=["code", "parent", "pos", "to", "fresh", "dir", "elabel", "vl", "dl", "place"])

    attached = cut(level.mapInPandas(cores, "core string, attach string").distinct(), "join-cores")
    pairs = attached.join(attached.select("core", F.col("attach").alias("other")), "core").where("attach <= other")
    made = cut(pairs.mapInPandas(unite, "code string").distinct(), "join-made")
    needed = made.mapInPandas(subs, "code string, sub string")
    missing = needed.join(level.withColumnRenamed("code", "sub"), "sub", "left_anti").select("code").distinct()
    rows = made.join(missing, "code", "left_anti").mapInPandas(plans, "code string, parent string, pos int, to int, fresh boolean, dir int, elabel int, vl int, dl int, place array<int>").limit(limit + 1).collect()
    if len(rows) > limit:
        raise RuntimeError(f"more than {limit} candidates in one level; raise the threshold")
    return {_parsed(r["code"]): (_parsed(r["parent"]), *r[2:]) for r in rows}


def join_levels(vertices: DataFrame, db: GraphDb, m: int, max_edges: int | None, row_budget: int | None = None, on_level=None):
    """Levels made bottom-up by candidate joins; vertices may carry several labels (column mine)."""
    spark = vertices.sparkSession
    half = growth.half_edges(vertices, db.edges, db.directed)
    stats = growth.GrowthStats(scans=1)
    half, rows = growth.pruned(half, m, MAX_PATTERNS)
    level = growth.seeds(half, rows, stats)
    levels = []
    while level is not None and level.codes:
        levels.append(level)
        if on_level:
            on_level(level)
        stats.per_level.append(len(level.codes))
        if max_edges is not None and level.n_edges >= max_edges:
            break
        number = {c: cid for cid, c in level.codes.items()}
        candidates = joined_candidates(spark, sorted(level.codes.values()))
        stats.candidates += len(candidates)
        if not candidates:
            break
        first = max(level.codes) + 1
        order = sorted(candidates)
        # places: positions of the candidate's canonical code in terms of parent positions
        rows = [(first + k, number[parent], *step) for k, (parent, *step) in enumerate(candidates[code] for code in order)]
        asked = F.broadcast(spark.createDataFrame(rows, "new int, cid int, pos int, to int, fresh boolean, dir int, elabel int, vl int, dl int, place array<int>"))
        at = level.embeddings.join(asked, "cid").withColumn("vid", F.element_at("vmap", F.col("pos") + 1))
        edges = half.select("graph_id", "vid", F.col("vlabel").alias("vl"), "eid", "dst", F.col("dlabel").alias("dl"), "dorig", "elabel", "dir")
        met = at.join(edges.hint("merge"), ["graph_id", "vid", "vl", "dl", "elabel", "dir"]).where(~F.array_contains("eids", F.col("eid")))
        met = met.where(F.when(F.col("fresh"), ~F.array_contains("vmap", F.col("dst"))).otherwise(F.element_at("vmap", F.least(F.col("to") + 1, F.size("vmap"))) == F.col("dst")))
        vmap = F.when(F.col("fresh"), F.array_append("vmap", F.col("dst"))).otherwise(F.col("vmap"))
        orig = F.when(F.col("fresh"), F.array_append("orig", F.col("dorig"))).otherwise(F.col("orig"))
        grown = cut(
            met.withColumn("v2", vmap).withColumn("o2", orig).select(
                F.col("new").alias("cid"), "graph_id",
                F.transform("place", lambda k: F.element_at("v2", k + 1)).alias("vmap"), F.transform("place", lambda k: F.element_at("o2", k + 1)).alias("orig"),
                F.array_append("eids", F.col("eid")).alias("eids"),
            ),
            "join-level",
        )
        stats.scans += 1
        if row_budget is not None and grown.limit(row_budget + 1).count() > row_budget:
            stats.budget_exceeded = True
            break
        counts = {r["cid"]: r["n"] for r in grown.groupBy("cid").agg(F.count_distinct("graph_id").alias("n")).where(F.col("n") >= m).collect()}
        codes = {first + k: c for k, c in enumerate(order) if first + k in counts}
        if not codes:
            break
        alive = spark.createDataFrame([(c,) for c in codes], "cid int")
        level = growth.Level(level.n_edges + 1, codes, counts, cut(grown.join(F.broadcast(alive), "cid", "left_semi"), "join-level"))
    return levels, stats


def level_join(db: GraphDb, tax: Taxonomy, eps: float, max_edges: int | None = None, row_budget: int | None = None) -> tuple[DataFrame, RunStats]:
    """Bottom-up and level-wise: joins patterns of size k-1, counts every generalised pattern by itself, and flags
    over-general patterns as soon as their level is known.  Flagged patterns leave the output at once but stay as
    join partners: a pattern above or beside them may still be wanted."""
    at, m = time.perf_counter(), db.min_count(eps)
    tax = tax.unify_roots()
    parents = tax.local_parents()
    kept: dict[tuple, int] = {}
    tests = [0, 0]

    def on_level(level):
        found = {c: level.counts[cid] for cid, c in level.codes.items()}
        tests[0] += level.embeddings.count()
        tests[1] += len(found)
        gone = overgeneral_codes(found, parents, tax.spark)
        kept.update({c: n for c, n in found.items() if c not in gone})

    _, stats = join_levels(cut(_generalised_vertices(db, tax, m), "generalised"), db, m, max_edges, row_budget, on_level)
    patterns = cut(_patterns(kept, tax, db.n_graphs), "patterns")
    run = RunStats("level_join", {"iso_tests": tests[0], "vectors": tests[1], "scans": stats.scans, "budget_exceeded": stats.budget_exceeded, "pattern_count": patterns.count()})
    run.add(total_s=time.perf_counter() - at)
    return patterns, run
