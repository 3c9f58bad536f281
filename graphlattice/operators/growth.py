"""Level-wise pattern growth on embedding tables: the ordinary miner that all methods share.

An embedding row is (cid, graph_id, w, vmap, orig, eids): the graph vertex, and its original label, at every position
of the pattern ``cid``, and the edges used; w is the number of equal graphs that the graph stands for.  All placements are kept, also those that symmetry makes alike.  A level
extends the canonical code of each pattern along its rightmost path by joining embeddings with half-edges on
(graph_id, vertex), counts distinct graphs, by weight, per extension, and keeps the frequent extensions whose code is minimal, so
each pattern is made by one parent only and no embedding appears twice.  The join, the dearest step, runs once a level: its
rows are written, counted, and read on.  Where the possible extensions are few enough to be listed beforehand, those
without a minimal code are never joined.

The join key is a vertex of a graph, not the graph, so a hub graph spreads over tasks; levels are written tables
that spill and survive lost executors.  The driver handles frequent codes only, never embeddings; beyond
``max_classes`` of them the run stops with a clear error.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import cut
from .walkcode import is_minimal, labels_of, rightmost_path

MAX_CLASSES = 200_000
#: Up to so many possible extensions of a level are listed, and their codes tested, before the join.
LISTED = 50_000


@dataclass
class Level:
    n_edges: int
    codes: dict[int, tuple]  # cid -> canonical code over the mined labels
    counts: dict[int, int]  # cid -> distinct graphs
    embeddings: DataFrame


@dataclass
class GrowthStats:
    candidates: int = 0
    not_minimal: int = 0
    embeddings: int = 0
    budget_exceeded: bool = False
    scans: int = 0
    next_cid: int = 0
    per_level: list = field(default_factory=list)


def half_edges(vertices: DataFrame, edges: DataFrame, directed: bool) -> DataFrame:
    """(graph_id, vid, vlabel, vorig, eid, dst, dlabel, dorig, elabel, dir, w), both ways, with lvl where edges have it; every graph weighs 1.

    vertices: graph_id, vid, mine (the label to mine on; several rows per vertex give it several labels), orig.
    """
    numbered = edges.withColumn("eid", F.xxhash64("src", "dst", "elabel"))
    lvl = ["lvl"] if "lvl" in edges.columns else []
    a = vertices.select("graph_id", F.col("vid").alias("src"), F.col("mine").alias("slabel"), F.col("orig").alias("sorig"))
    b = vertices.select("graph_id", F.col("vid").alias("dst"), F.col("mine").alias("dlabel"), F.col("orig").alias("dorig"))
    # a written table is judged by its compressed size: unasked, millions of vertices would be sent through the driver
    both = numbered.join(a.hint("merge"), ["graph_id", "src"]).join(b.hint("merge"), ["graph_id", "dst"])
    there = both.select(
        "graph_id", F.col("src").alias("vid"), F.col("slabel").alias("vlabel"), F.col("sorig").alias("vorig"), "eid", "dst", "dlabel", "dorig", "elabel", F.lit(1 if directed else 0).alias("dir"), F.lit(1).cast("long").alias("w"), *lvl
    )
    back = both.select(
        "graph_id", F.col("dst").alias("vid"), F.col("dlabel").alias("vlabel"), F.col("dorig").alias("vorig"), "eid", F.col("src").alias("dst"), F.col("slabel").alias("dlabel"), F.col("sorig").alias("dorig"), "elabel", F.lit(2 if directed else 0).alias("dir"), F.lit(1).cast("long").alias("w"), *lvl
    )
    return there.unionByName(back)


_EXTENSION = ["cid", "pos", "to", "dir", "elabel", "vl", "dl"]


def frequent_triples(half: DataFrame, m: int) -> DataFrame:
    """(vl, dir, elabel, dl, n_graphs): one-edge extensions found in at least m graphs."""
    return (
        half.select(F.col("vlabel").alias("vl"), "dir", "elabel", F.col("dlabel").alias("dl"), "graph_id", "w")
        .distinct()
        .groupBy("vl", "dir", "elabel", "dl")
        .agg(F.sum("w").alias("n_graphs"))
        .where(F.col("n_graphs") >= m)
    )


def _check(n: int, limit: int) -> None:
    if n > limit:
        raise RuntimeError(f"more than {limit} frequent extensions in one level; raise max_classes or the threshold")


def pruned(half: DataFrame, m: int, max_classes: int = MAX_CLASSES) -> tuple[DataFrame, list]:
    """The half-edges of frequent one-edge extensions, written once, and those extensions."""
    half = cut(half, "half-edges")
    rows = frequent_triples(half, m).limit(max_classes + 1).collect()
    _check(len(rows), max_classes)
    keep = half.sparkSession.createDataFrame([(r["vl"], r["dir"], r["elabel"], r["dl"]) for r in rows], "vlabel int, dir int, elabel int, dlabel int")
    return half.join(F.broadcast(keep), ["vlabel", "dir", "elabel", "dlabel"], "left_semi"), rows  # at most max_classes rows are sent


def _lvl(rows: DataFrame, *names: str) -> list[str]:
    """``lvl`` and further columns where the edges have levels: an embedding's is that of its highest edge."""
    return ["lvl", *names] if "lvl" in rows.columns else []


def seeds(half: DataFrame, triples: list, stats: GrowthStats) -> Level:
    """All frequent one-edge patterns with their embeddings."""
    stats.candidates += len(triples)
    codes, counts = {}, {}
    for r in sorted(triples, key=lambda r: (r["vl"], r["dir"], r["elabel"], r["dl"])):
        code = ((0, 1, r["vl"], (r["dir"], r["elabel"]), r["dl"]),)
        if is_minimal(code):
            cid = stats.next_cid
            stats.next_cid += 1
            codes[cid], counts[cid] = code, r["n_graphs"]
        else:
            stats.not_minimal += 1
    spark = half.sparkSession
    chosen = spark.createDataFrame([(cid, c[0][2], c[0][3][0], c[0][3][1], c[0][4]) for cid, c in codes.items()], "cid int, vlabel int, dir int, elabel int, dlabel int")
    embeddings = half.join(F.broadcast(chosen), ["vlabel", "dir", "elabel", "dlabel"]).select(
        "cid", "graph_id", "w", F.array("vid", "dst").alias("vmap"), F.array("vorig", "dorig").alias("orig"), F.array("eid").alias("eids"), *_lvl(half)
    )
    return Level(1, codes, counts, embeddings)


def extensions(level: Level, half: DataFrame) -> DataFrame:
    """Every one-step extension of every embedding along the rightmost path."""
    spark = half.sparkSession
    rows = []
    for cid, code in level.codes.items():
        path = rightmost_path(code)
        n = max(path) + 1
        rows.append((cid, path, n))
    paths = spark.createDataFrame(rows, "cid int, path array<int>, n int")
    at = (
        level.embeddings.join(F.broadcast(paths), "cid")
        .withColumn("pos", F.explode("path"))
        .withColumn("vid", F.element_at("vmap", F.col("pos") + 1))
    )
    edges = half.select("graph_id", "vid", F.col("vlabel").alias("vl"), "eid", "dst", F.col("dlabel").alias("dl"), "dorig", "elabel", "dir", *[F.col(c).alias("elvl") for c in _lvl(half)])
    met = at.join(edges.hint("merge"), ["graph_id", "vid"]).where(~F.array_contains("eids", F.col("eid")))
    met = met.withColumn("found", F.array_position("vmap", F.col("dst")).cast("int") - 1)
    closing = (F.col("found") >= 0) & (F.col("pos") == F.element_at("path", 1)) & F.array_contains("path", F.col("found"))
    return met.where((F.col("found") < 0) | closing).withColumn("to", F.when(F.col("found") < 0, F.col("n")).otherwise(F.col("found")))


def _labelled(code_table: DataFrame, met: DataFrame) -> DataFrame:
    """Keep rows whose vertex labels agree with the pattern's: a vertex may carry several labels."""
    return met.join(F.broadcast(code_table), "cid").where(
        (F.col("vl") == F.element_at("plabels", F.col("pos") + 1)) & ((F.col("found") < 0) | (F.col("dl") == F.element_at("plabels", F.col("found") + 1)))
    )


def listed(level: Level, triples: list, first_cid: int, stats: GrowthStats) -> dict[int, tuple] | None:
    """{new cid: (cid, extension)} of all extensions with frequent edges and minimal codes; None if they are too many."""
    if len(level.codes) * len(triples) > LISTED:
        return None
    by_label: dict[int, list] = {}
    for r in triples:
        by_label.setdefault(r["vl"], []).append((r["dir"], r["elabel"], r["dl"]))
    out: dict[int, tuple] = {}
    for cid, code in sorted(level.codes.items()):
        labels, path = labels_of(code), rightmost_path(code)
        for pos in path:
            for d, el, dl in by_label.get(labels[pos], ()):
                ends = [len(labels)]
                if pos == path[0]:  # the rightmost vertex also closes cycles, to where no equal edge leads yet
                    ends += [to for to in path[1:] if labels[to] == dl and not _present(code, pos, to, d, el)]
                for to in ends:
                    if is_minimal((*code, (pos, to, labels[pos], (d, el), dl))):
                        out[first_cid + len(out)] = (cid, pos, to, d, el, labels[pos], dl)
                    else:
                        stats.not_minimal += 1
    return out


def _present(code: tuple, pos: int, to: int, d: int, el: int) -> bool:
    flipped = {0: 0, 1: 2, 2: 1}[d]
    return any((i, j, e) in ((pos, to, (d, el)), (to, pos, (flipped, el))) for i, j, _, e, _ in code)


def _counted(rows: DataFrame, key: list[str], m: int) -> DataFrame:
    """Distinct graphs of each key, where they are m or more."""
    return rows.select(*key, "graph_id", "w").distinct().groupBy(*key).agg(F.sum("w").alias("n_graphs")).where(F.col("n_graphs") >= m)


def _grown(met: DataFrame, cid: str) -> DataFrame:
    """Embeddings of the extended patterns."""
    new_vertex = F.col("found") < 0
    return met.select(
        F.col(cid).alias("cid"),
        "graph_id",
        "w",
        F.when(new_vertex, F.array_append("vmap", F.col("dst"))).otherwise(F.col("vmap")).alias("vmap"),
        F.when(new_vertex, F.array_append("orig", F.col("dorig"))).otherwise(F.col("orig")).alias("orig"),
        F.array_append("eids", F.col("eid")).alias("eids"),
        *[F.greatest(c, "elvl").alias(c) for c in _lvl(met)],
    )


def grow(level: Level, half: DataFrame, triples: list, m: int, stats: GrowthStats, max_classes: int = MAX_CLASSES, row_budget: int | None = None) -> Level | None:
    """The next level, or None when nothing frequent is left or the row budget is passed."""
    spark = half.sparkSession
    purpose = f"level-{level.n_edges + 1}"
    codes, counts = {}, {}
    asked = listed(level, triples, stats.next_cid, stats)
    if asked is not None:
        if not asked:
            return None
        picks = spark.createDataFrame([(new, *x) for new, x in asked.items()], "new int, cid int, pos int, to int, dir int, elabel int, vl int, dl int")
        embeddings = cut(_grown(extensions(level, half).join(F.broadcast(picks), _EXTENSION), "new"), purpose)
        rows = _counted(embeddings, ["cid"], m).collect()  # at most LISTED rows
        for r in sorted(rows, key=lambda r: r["cid"]):
            cid, pos, to, d, el, vl, dl = asked[r["cid"]]
            codes[r["cid"]], counts[r["cid"]] = (*level.codes[cid], (pos, to, vl, (d, el), dl)), r["n_graphs"]
        stats.candidates += len(rows)
        stats.next_cid += len(asked)
        if 0 < len(codes) < len(asked):
            embeddings = embeddings.join(F.broadcast(spark.createDataFrame([(c,) for c in codes], "cid int")), "cid", "left_semi")
    else:
        labels = spark.createDataFrame([(cid, labels_of(code)) for cid, code in level.codes.items()], "cid int, plabels array<int>")
        met = cut(_labelled(labels, extensions(level, half)).select(*_EXTENSION, "graph_id", "w", "found", "vmap", "orig", "eids", "eid", "dst", "dorig", *_lvl(half, "elvl")), purpose)
        rows = _counted(met, _EXTENSION, m).limit(max_classes + 1).collect()
        _check(len(rows), max_classes)
        stats.candidates += len(rows)
        chosen = []
        for r in sorted(rows, key=lambda r: tuple(r[c] for c in _EXTENSION)):
            code = (*level.codes[r["cid"]], (r["pos"], r["to"], r["vl"], (r["dir"], r["elabel"]), r["dl"]))
            if is_minimal(code):
                cid = stats.next_cid
                stats.next_cid += 1
                codes[cid], counts[cid] = code, r["n_graphs"]
                chosen.append((cid, *[r[c] for c in _EXTENSION]))
            else:
                stats.not_minimal += 1
        picks = spark.createDataFrame(chosen, "new int, cid int, pos int, to int, dir int, elabel int, vl int, dl int")
        embeddings = _grown(met.join(F.broadcast(picks), _EXTENSION), "new")
    stats.scans += 1
    if not codes:
        return None
    _check(len(codes), max_classes)
    if row_budget is not None and embeddings.limit(row_budget + 1).count() > row_budget:
        stats.budget_exceeded = True
        return None
    return Level(level.n_edges + 1, codes, counts, embeddings)


def split(level: Level, rows: int) -> list[Level]:
    """The level in parts of about ``rows`` embeddings, whole patterns each; one part if it is small enough."""
    if len(level.codes) < 2:
        return [level]
    sizes = {r["cid"]: r["n"] for r in level.embeddings.groupBy("cid").agg(F.count(F.lit(1)).alias("n")).collect()}  # a row per pattern
    parts, now, size = [], [], 0
    for cid in sorted(level.codes):
        if now and size + sizes.get(cid, 0) > rows:
            parts.append(now)
            now, size = [], 0
        now.append(cid)
        size += sizes.get(cid, 0)
    parts.append(now)
    if len(parts) == 1:
        return [level]
    spark = level.embeddings.sparkSession
    return [
        Level(level.n_edges, {c: level.codes[c] for c in p}, {c: level.counts[c] for c in p}, level.embeddings.join(F.broadcast(spark.createDataFrame([(c,) for c in p], "cid int")), "cid", "left_semi"))
        for p in parts
    ]


def mine(half: DataFrame, m: int, max_edges: int | None = None, max_classes: int = MAX_CLASSES, row_budget: int | None = None, chunk_rows: int | None = None) -> tuple[list[Level], GrowthStats]:
    """All frequent connected patterns on the mined labels, level by level.

    With chunk_rows a level of more embeddings is grown in parts, each to its end before the next: a pattern has one
    parent only, so parts are independent, and the candidates of one part bound what is in flight.
    """
    stats = GrowthStats(scans=1)
    half, triples = pruned(half, m, max_classes)
    todo = [seeds(half, triples, stats)]
    levels: list[Level] = []
    while todo:
        level = todo.pop()
        if not level.codes:
            continue
        levels.append(level)
        stats.per_level.append(len(level.codes))
        if max_edges is not None and level.n_edges >= max_edges:
            continue
        for part in reversed(split(level, chunk_rows)) if chunk_rows else [level]:
            grown = grow(part, half, triples, m, stats, max_classes, row_budget)
            if grown is not None:
                todo.append(grown)
            if stats.budget_exceeded:
                return levels, stats
    return levels, stats
