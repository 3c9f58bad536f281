"""Graphs as rows over the labels that can matter at a threshold; equal graphs become one that counts for all.

A label bears on the result by its frequent ancestors only, so labels with the same ones are one label.  A label's vertices
bound its graphs from above: that leaves a few labels of even a large taxonomy before any graph is looked at.  A graph
is then a row of its vertices' labels and its edges, vertices being numbered by label; half-edges come out of that row
without a join, and rows that are equal are kept once, with their number as weight ``w``.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import GraphDb
from ..storage import cut
from ..taxonomy import SMALL_LINKS, Local, Taxonomy, arrow_frame

#: A database with a larger graph than this is mined from its tables of vertices and edges.
MOST_VERTICES = 1000
#: Up to so many edges equal graphs are looked for.
ALIKE = 16
#: So many different sets of possibly frequent ancestors may travel.
MAX_STANDINS = 20_000
#: Up to so many labels are looked up by a broadcast of two numbers each.
SENT_LABELS = 2_000_000


@dataclass
class Folded:
    half: DataFrame  # half-edges, with the weight of their graph
    tax: Taxonomy  # the labels that may be frequent; its reach also knows the labels that stand for others
    supports: dict[int, int]  # graphs of each of its labels


def fold(db: GraphDb, tax: Taxonomy, m: int) -> Folded | None:
    """The database for thresholds of m graphs and more; None where a graph or the labels left are too large."""
    largest = db.stats.get("largest")
    if largest is None:
        largest = db.vertices.groupBy("graph_id").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    if largest > MOST_VERTICES:
        return None
    found = _standins(db, tax, m) if tax.local() is None else _local_standins(db, tax, m)
    if found is None:
        return None
    local, sets, standin = found
    small = Taxonomy.from_local(tax.spark, local)
    reach = local.reach()
    for rep, above in sets.items():
        reach.setdefault(rep, dict.fromkeys(above, 0))
    alike = None if db.paths is None else _alike_paths(db, standin)
    rows = cut(_rows(db, standin) if alike is None else alike, "graphs")
    return Folded(_half(_alike(rows) if alike is None else rows, db.directed, small), small, _supports(rows, {rep: list(above) for rep, above in sets.items()}))


def _local_standins(db: GraphDb, tax: Taxonomy, m: int) -> tuple[Local, dict[int, list[int]], DataFrame] | None:
    """The taxonomy of the labels that may be frequent; per label that stands for others its ancestors there; (label, rep)."""
    own = tax.local()
    reach = own.reach()
    met = {r["label"]: r["n"] for r in db.vertices.groupBy("label").agg(F.count(F.lit(1)).alias("n")).collect() if r["label"] in reach}  # at most the taxonomy
    n: dict[int, int] = {}
    for x, k in met.items():
        for a in reach[x]:
            n[a] = n.get(a, 0) + k
    keep = {a for a, k in n.items() if k >= m}
    above = {x: tuple(sorted(a for a in reach[x] if a in keep)) for x in sorted(met)}
    rep: dict[tuple, int] = {}
    for x, key in above.items():
        rep.setdefault(key, x)
    rep.pop((), None)
    if not keep or len(rep) > MAX_STANDINS:
        return None
    parents = {c: [p for p in ps if p in keep] for c, ps in own.parents.items() if c in keep}
    local = Local({x: name for x, name in own.names.items() if x in keep}, {c: ps for c, ps in parents.items() if ps}, own.artificial & keep)
    standin = {x: rep[key] for x, key in above.items() if key}
    table = arrow_frame(tax.spark, {"label": ("int", list(standin)), "rep": ("int", list(standin.values()))})
    return local, {x: list(key) for key, x in rep.items()}, F.broadcast(table)


def _standins(db: GraphDb, tax: Taxonomy, m: int) -> tuple[Local, dict[int, list[int]], DataFrame] | None:
    """The same for a large taxonomy, on tables."""
    met = cut(db.vertices.groupBy("label").agg(F.count(F.lit(1)).alias("n")), "labels-met")
    up = cut(met.join(tax.closure().select("label", "anc"), "label"), "ancestors")
    may = up.groupBy("anc").agg(F.sum("n").alias("n")).where(F.col("n") >= m).select("anc").limit(SMALL_LINKS + 1).collect()
    if not may or len(may) > SMALL_LINKS:
        return None
    ids = F.broadcast(arrow_frame(tax.spark, {"anc": ("int", [r["anc"] for r in may])}))
    told = cut(up.join(ids, "anc").groupBy("label").agg(F.array_sort(F.collect_set("anc")).alias("above")), "stand-ins")
    kinds = told.groupBy("above").agg(F.min("label").alias("rep"))
    sets = {r["rep"]: list(r["above"]) for r in kinds.limit(MAX_STANDINS + 1).collect()}
    if len(sets) > MAX_STANDINS:
        return None
    labels = tax.labels.join(ids, F.col("label_id") == F.col("anc"), "left_semi").select("label_id", "name", "is_artificial").collect()  # at most SMALL_LINKS
    parents: dict[int, list[int]] = {}
    for r in tax.isa.join(ids, F.col("child") == F.col("anc"), "left_semi").select("child", "parent").collect():
        parents.setdefault(r["child"], []).append(r["parent"])
    local = Local({r["label_id"]: r["name"] for r in labels}, {c: sorted(ps) for c, ps in parents.items()}, {r["label_id"] for r in labels if r["is_artificial"]})
    standin = told.join(F.broadcast(kinds), "above").select("label", "rep")
    return local, sets, F.broadcast(standin) if told.count() <= SENT_LABELS else standin


def _rows(db: GraphDb, standin: DataFrame) -> DataFrame:
    """(reps, es): a graph's labels, in order, and its edges between places in that list; vertices without a possibly frequent label are left out."""
    lvl = ["lvl"] if "lvl" in db.edges.columns else []
    vertices = db.vertices.join(standin, "label").groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("rep", "vid"))).alias("vs"))
    edges = db.edges.groupBy("graph_id").agg(F.collect_list(F.struct("src", "dst", "elabel", *lvl)).alias("es"))
    rows = vertices.join(edges.hint("merge"), "graph_id", "left").select(F.col("vs")["rep"].alias("reps"), F.col("vs")["vid"].alias("vids"), "es")

    def place(e):
        a, b = ((F.array_position("vids", e[k]) - 1).cast("int") for k in ("src", "dst"))
        return F.struct((a if db.directed else F.least(a, b)).alias("src"), (b if db.directed else F.greatest(a, b)).alias("dst"), e["elabel"].alias("elabel"), *[e[c].alias(c) for c in lvl])

    placed = F.filter(F.transform("es", place), lambda e: (e["src"] >= 0) & (e["dst"] >= 0))
    return rows.select("reps", F.array_sort(placed).alias("es"))


def _alike_paths(db: GraphDb, standin: DataFrame) -> DataFrame | None:
    """(reps, es, w) of a database of paths, from their rows alone; -1 stands for a label that cannot be frequent.  None where the stand-ins may not travel.

    Equal paths, read from either end where edges have no direction, are one graph before its edges are made.
    """
    spark = db.paths.sparkSession
    sent = standin.limit(SENT_LABELS + 1).toArrow()
    if sent.num_rows > SENT_LABELS:
        return None
    label, rep = (np.asarray(sent.column(c).combine_chunks()) for c in ("label", "rep"))
    order = np.argsort(label)
    held = spark.sparkContext.broadcast((label[order], rep[order]))

    def run(batches):
        label, rep = held.value
        for batch in batches:
            column = batch.column(0)
            own = np.asarray(column.flatten().fill_null(-1))
            at = np.minimum(np.searchsorted(label, own), len(label) - 1)
            reps = np.where(label[at] == own, rep[at], -1)
            ends = np.concatenate(([0], np.cumsum(np.asarray(column.value_lengths()))))
            yield pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(reps, pa.int32()))], names=["reps"])

    paths = db.paths.select("labels").mapInArrow(run, "reps array<int>")
    if not db.directed:
        paths = paths.select(F.least("reps", F.reverse("reps")).alias("reps"))
    few = paths.where(F.size("reps") <= ALIKE).groupBy("reps").agg(F.count(F.lit(1)).alias("w"))
    many = paths.where(F.size("reps") > ALIKE).select("reps", F.lit(1).cast("long").alias("w"))

    def apart(k: int):
        return F.transform("reps", lambda _, i: F.struct((i - k).cast("int").alias("src"), i.cast("int").alias("dst"), F.lit(0).alias("elabel"), F.lit(k).alias("lvl")))

    es = F.filter(F.concat(*[apart(k + 1) for k in range(db.window)]), lambda e: (e["src"] >= 0) & (F.get("reps", e["src"]) >= 0) & (F.get("reps", e["dst"]) >= 0))
    return few.unionByName(many).select("reps", es.alias("es"), "w")


def _alike(rows: DataFrame) -> DataFrame:
    """Equal rows once, with their number; graphs without an edge are left out."""
    few = rows.where((F.size("es") > 0) & (F.size("es") <= ALIKE)).groupBy("reps", "es").agg(F.count(F.lit(1)).alias("w"))
    many = rows.where(F.size("es") > ALIKE).select("reps", "es", F.lit(1).cast("long").alias("w"))
    return few.unionByName(many)


def _half(rows: DataFrame, directed: bool, tax: Taxonomy) -> DataFrame:
    """As ``growth.half_edges``; graphs are numbered anew, and edges within a graph."""
    graphs = rows.withColumn("graph_id", F.monotonically_increasing_id())
    lvl = [c for c in rows.schema["es"].dataType.elementType.names if c == "lvl"]
    named = F.transform("es", lambda e: F.struct(e["src"].alias("src"), e["dst"].alias("dst"), e["elabel"].alias("elabel"), *[e[c].alias(c) for c in lvl], F.element_at("reps", e["src"] + 1).alias("so"), F.element_at("reps", e["dst"] + 1).alias("do")))
    lines = graphs.select("graph_id", "w", F.posexplode(named).alias("eid", "e"))

    def side(a: str, b: str, d: int):
        return F.struct(F.col("e")[a].alias("vid"), F.col("e")[f"{a[0]}o"].alias("vorig"), F.col("e")[b].alias("dst"), F.col("e")[f"{b[0]}o"].alias("dorig"), F.lit(d).alias("dir"))

    both = lines.select("graph_id", "w", F.col("eid").cast("long").alias("eid"), F.col("e")["elabel"].alias("elabel"), *[F.col("e")[c].alias(c) for c in lvl], F.explode(F.array(side("src", "dst", 1 if directed else 0), side("dst", "src", 2 if directed else 0))).alias("h"))
    half = both.select("graph_id", "w", "eid", "elabel", *lvl, "h.*")
    local = tax.local()
    root = {x: a for x, above in local.reach().items() for a in above if not local.parents.get(a)}
    if len(set(root.values())) == 1:
        (top,) = set(root.values())
        half = half.withColumn("vlabel", F.lit(top)).withColumn("dlabel", F.lit(top))
    else:
        tops = arrow_frame(tax.spark, {"o": ("int", list(root)), "top": ("int", list(root.values()))})
        for own, label in (("vorig", "vlabel"), ("dorig", "dlabel")):
            half = half.join(F.broadcast(tops.select(F.col("o").alias(own), F.col("top").alias(label))), own)
    return half.select("graph_id", "vid", "vlabel", "vorig", "eid", "dst", "dlabel", "dorig", "elabel", "dir", "w", *lvl)


def _supports(rows: DataFrame, above: dict[int, list[int]]) -> dict[int, int]:
    """Graphs, also those without an edge, in which each label or one below it occurs."""
    reps = np.array(sorted(above), dtype=np.int64)
    labels = np.array(sorted({a for x in above.values() for a in x}), dtype=np.int64)
    lens = np.array([len(above[r]) for r in reps.tolist()], dtype=np.int64)
    flat = np.searchsorted(labels, np.array([a for r in reps.tolist() for a in above[r]], dtype=np.int64))
    held = rows.sparkSession.sparkContext.broadcast((reps, lens, np.cumsum(lens) - lens, flat, len(labels)))

    def run(batches):
        reps, lens, start, flat, n = held.value
        total = np.zeros(n, dtype=np.int64)
        for batch in batches:
            column, weight = batch.column(0), np.asarray(batch.column(1))
            size = np.asarray(column.value_lengths())
            code = np.searchsorted(reps, np.asarray(column.flatten()))
            key = np.unique(np.repeat(np.arange(len(size), dtype=np.int64), size) * len(reps) + code)
            row, code = key // len(reps), key % len(reps)
            k = lens[code]
            at = np.repeat(start[code], k) + np.arange(k.sum()) - np.repeat(np.cumsum(k) - k, k)
            met = np.unique(np.repeat(row, k) * n + flat[at])
            np.add.at(total, met % n, weight[met // n])
        met = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(met, pa.int32()), pa.array(total[met], pa.int64())], names=["k", "n"])

    known = F.filter("reps", lambda x: x >= 0)
    counted = rows.select(known, F.col("w") if "w" in rows.columns else F.lit(1).cast("long").alias("w")).mapInArrow(run, "k int, n long").groupBy("k").agg(F.sum("n").alias("n")).collect()  # a row per label
    return {int(labels[r["k"]]): r["n"] for r in counted}
