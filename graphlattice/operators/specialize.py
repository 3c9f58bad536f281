"""Specialisation of pattern classes: every frequent label vector, from the occurrences of the class alone.

Vectors are made in rounds.  Each vector has one predecessor: its last position that is not the class label, set
back to that label's first parent.  So a vector is extended only at its last changed position or later, and only to
children whose first parent is the current label: nothing is made twice and no duplicate has to be removed.  A
predecessor generalises its successor, so it is frequent whenever the successor is, and nothing is missed.

A member row is (cid, vec, last, graph_id, w, orig); w is the number of graphs that the graph stands for.  Its extensions are those children that the original label at the
position has as ancestors; the support of a new vector is the weight of its distinct graphs.  No graph is read again.

Over-general vectors are found afterwards by one equi-join: a vector removes those of its one-label generalisations
that have equal support.  Any more special vector of equal support implies one that is one label away, as supports
in between are squeezed, so one step is enough, and all positions and all parents are compared.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from ..storage import cut
from ..taxonomy import Taxonomy, sendable
from .occindex import position_links, weighted

VECTORS = "cid int, vec array<int>, support_cnt long"


def _set(array: str, pos: str, value: str):
    """array with the element at pos (from 0) replaced."""
    return F.transform(F.col(array), lambda x, i: F.when(i == F.col(pos), F.col(value)).otherwise(x))


def enumerate_vectors(occ: DataFrame, starts: DataFrame, link: DataFrame, tax: Taxonomy, m: int, stats: dict | None = None, dedupe: str = "canonical") -> DataFrame:
    """All frequent vectors (cid, vec, support_cnt), class vectors included.

    occ: cid, graph_id, orig; starts: cid, vec, support_cnt; link: the positions' links.  dedupe 'canonical' makes each vector
    from its one predecessor; 'distinct' makes it from all of them and removes the duplicates, which are counted.
    """
    stats = stats if stats is not None else {}
    canonical = dedupe == "canonical"
    steps = link.where("first" if canonical else "child >= 0").select("cid", "pos", F.col("label").alias("here"), "child")
    closure = tax.closure().select(F.col("label").alias("o"), F.col("anc").alias("child"))
    closure = sendable(tax, closure)
    # equal label vectors in one graph count once, so they are folded
    members = cut(weighted(occ).select("cid", "graph_id", "w", "orig").distinct().join(starts.select("cid", "vec"), "cid").withColumn("last", F.lit(0)), "members")
    found = starts.select("cid", "vec", "support_cnt")
    seen = starts.select("cid", "vec")
    tried = duplicates = 0
    while True:
        wider = (
            members.withColumn("pos", F.explode(F.sequence(F.col("last") if canonical else F.lit(0), F.size("vec") - 1)))
            .withColumn("here", F.element_at("vec", F.col("pos") + 1))
            .withColumn("o", F.element_at("orig", F.col("pos") + 1))
            .join(steps, ["cid", "pos", "here"])
            .join(closure, ["o", "child"])
            .select("cid", _set("vec", "pos", "child").alias("vec"), F.col("pos").alias("last"), "here", "graph_id", "w", "orig")
        )
        wider = cut(wider, "wider")  # counted, and extended again where it lives
        if not canonical:
            made = wider.select("cid", "vec", "last", "here").distinct()
            ways, distinct, fresh = made.count(), made.select("cid", "vec").distinct().count(), made.select("cid", "vec").distinct().join(seen, ["cid", "vec"], "left_anti").count()
            duplicates += ways - fresh
            tried += ways - distinct
            wider = wider.dropDuplicates(["cid", "vec", "graph_id", "orig"]).join(seen, ["cid", "vec"], "left_anti")
        counted = cut(wider.select("cid", "vec", "graph_id", "w").distinct().groupBy("cid", "vec").agg(F.sum("w").alias("support_cnt")), "counted")
        alive = counted.where(F.col("support_cnt") >= m)
        n, more = counted.agg(F.count(F.lit(1)), F.count_if(F.col("support_cnt") >= m)).first()
        tried += n
        if not more:
            stats["and_operations"] = stats.get("and_operations", 0) + tried
            stats["duplicates"] = stats.get("duplicates", 0) + duplicates
            return found
        found = found.unionByName(alive)
        seen = seen.unionByName(counted.select("cid", "vec"))
        members = wider.drop("here").join(alive.select("cid", "vec"), ["cid", "vec"], "left_semi")


def judged(vectors: DataFrame, starts: DataFrame, link: DataFrame, symmetries: DataFrame) -> DataFrame:
    """vectors with flags: ``copy`` (a symmetry of the skeleton gives a smaller one), ``over`` (over-general, found by an equal
    support one step below or by contraction) and ``hidden`` (over-general, but none of the vectors made from it shows that)."""
    up = link.where("child >= 0").select("cid", "pos", F.col("child").alias("here"), F.col("label").alias("parent"), "first")
    base = starts.select("cid", F.col("vec").alias("start"))
    flat = vectors.join(base, "cid").withColumn("last", F.coalesce(F.array_max(F.transform(F.arrays_zip("vec", "start"), lambda x, i: F.when(x["vec"] != x["start"], i))), F.lit(-1)))
    general = (
        flat.select("cid", "support_cnt", "vec", "last", F.posexplode("vec").alias("pos", "here"))
        .join(up, ["cid", "pos", "here"])
        .select("cid", "support_cnt", _set("vec", "pos", "parent").alias("vec"), ((F.col("pos") == F.col("last")) & F.col("first")).alias("own"))
    )
    general = general.groupBy("cid", "vec", "support_cnt").agg(F.max("own").alias("shown"))
    gone = link.where("suppressed").select("cid", "pos", F.col("label").alias("here")).distinct()
    left_out = vectors.select("cid", "vec", F.posexplode("vec").alias("pos", "here")).join(gone, ["cid", "pos", "here"], "left_semi").select("cid", "vec").distinct().withColumn("left_out", F.lit(True))
    smallest = F.array_min(F.transform("perms", lambda p: F.transform(p, lambda i: F.element_at("vec", i + 1))))
    flagged = vectors.join(general, ["cid", "vec", "support_cnt"], "left").join(left_out, ["cid", "vec"], "left").join(F.broadcast(symmetries), "cid", "left")
    over = F.col("shown").isNotNull() | F.col("left_out").isNotNull()
    return flagged.select(
        "cid", "vec", "support_cnt",
        (F.col("perms").isNotNull() & (F.col("vec") != smallest)).alias("copy"), over.alias("over"), (F.col("shown").isNotNull() & ~F.col("shown") & F.col("left_out").isNull()).alias("hidden"),
    )


class FrontierTooLarge(RuntimeError):
    """A round asks for more vectors than may travel with a plan."""


def enumerate_bitsets(occ: DataFrame, starts: DataFrame, link: DataFrame, tax: Taxonomy, m: int, shards: int = 16, stats: dict | None = None, max_frontier: int = 200_000) -> DataFrame:
    """The same vectors by intersecting bit sets.

    Occurrences are dealt by a hash of the graph; a task holds one shard of one class, numbers its occurrences in graph
    order, and intersects the sets of a vector's labels.  Shards have no graph in common, so their supports add.  The
    frontier travels with the plan and is bounded by ``max_frontier`` vectors a round; links and ancestors do too, so the
    taxonomy must have a local copy.
    """
    spark = occ.sparkSession
    ship(spark)
    stats = stats if stats is not None else {}
    if tax.local() is None:
        raise FrontierTooLarge("the taxonomy has no local copy; use the row form")
    children: dict[tuple, list[int]] = {}
    for r in link.where("first").select("cid", "pos", "label", "child").toLocalIterator():  # classes of frequent codes, labels of a local taxonomy
        children.setdefault((r["cid"], r["pos"], r["label"]), []).append(r["child"])
    anc = spark.sparkContext.broadcast({x: set(above) for x, above in tax.local().reach().items()})
    sharded = cut(weighted(occ).select("cid", "graph_id", "w", "orig").distinct().withColumn("shard", F.pmod(F.xxhash64("graph_id"), F.lit(shards)).cast("int")), "shards")
    found = [(r["cid"], list(r["vec"]), r["support_cnt"]) for r in starts.select("cid", "vec", "support_cnt").toLocalIterator()]
    frontier = [(cid, tuple(vec), 0) for cid, vec, _ in found]
    tried = 0
    while frontier:
        asked: dict[int, list[tuple]] = {}
        for cid, vec, last in frontier:
            for pos in range(last, len(vec)):
                for child in children.get((cid, pos, vec[pos]), ()):
                    asked.setdefault(cid, []).append((*vec[:pos], child, *vec[pos + 1 :], pos))
        n = sum(map(len, asked.values()))
        tried += n
        if n > max_frontier:
            raise FrontierTooLarge(f"more than {max_frontier} vectors in a round; use the row form")
        if not asked:
            break
        held = spark.sparkContext.broadcast(asked)

        def count(frame: pd.DataFrame) -> pd.DataFrame:
            cid = int(frame["cid"].iloc[0])
            frame = frame.sort_values("graph_id", kind="stable")
            graph = frame["graph_id"].to_numpy()
            start = np.flatnonzero(np.concatenate(([True], graph[1:] != graph[:-1])))
            weight = frame["w"].to_numpy()[start]
            orig = np.array(frame["orig"].tolist())
            sets: dict[tuple, np.ndarray] = {}

            def bits(pos: int, label: int) -> np.ndarray:
                if (pos, label) not in sets:
                    values, inverse = np.unique(orig[:, pos], return_inverse=True)
                    sets[pos, label] = np.array([label in anc.value[o] for o in values.tolist()])[inverse]
                return sets[pos, label]

            out = []
            for k, (*vec, _) in enumerate(held.value.get(cid, ())):
                hit = bits(0, vec[0])
                for pos in range(1, len(vec)):
                    hit = hit & bits(pos, vec[pos])
                if hit.any():
                    out.append((cid, k, int(weight[np.logical_or.reduceat(hit, start)].sum())))
            return pd.DataFrame(out, columns=["cid", "k", "n"])

        wanted = sharded.join(F.broadcast(spark.createDataFrame([(c,) for c in asked], "cid int")), "cid", "left_semi")
        rows = wanted.groupBy("cid", "shard").applyInPandas(count, "cid int, k int, n long").groupBy("cid", "k").agg(F.sum("n").alias("n")).where(F.col("n") >= m).collect()  # at most max_frontier
        frontier = []
        for r in sorted(rows, key=lambda r: (r["cid"], r["k"])):
            *vec, pos = asked[r["cid"]][r["k"]]
            found.append((r["cid"], vec, r["n"]))
            frontier.append((r["cid"], tuple(vec), pos))
    stats["and_operations"] = stats.get("and_operations", 0) + tried
    return spark.createDataFrame(found, VECTORS)


#: What step 3 counts per class: children tried; vectors made again ('distinct' only); frequent vectors; those that a symmetry
#: turns into a smaller one; of the others the over-general, and those of these that no vector made from them shows; labels
#: of the index; class labels lowered and other labels contracted.
COUNTERS = ("and_operations", "duplicates", "vectors", "copies", "overgeneral", "hidden", "index_labels", "lowered", "contracted")


def _position(n_occ: dict[int, int], parents: dict, top: bool, rest: bool, canonical: bool, n: dict) -> tuple[dict, dict, set]:
    """Children to try, parents to compare with, and left-out labels of one position; counted in n."""
    pairs, gone = position_links(n_occ, parents, top, rest)
    down: dict[int, list[int]] = {}
    general: dict[int, list[int]] = {}
    for x, c, first in pairs:
        general.setdefault(c, []).append(x)
        if first or not canonical:
            down.setdefault(x, []).append(c)
    n["index_labels"] += len(n_occ)
    lowered = sum(not any(p in n_occ for p in parents.get(x, ())) for x in gone)
    n["lowered"] += lowered
    n["contracted"] += len(gone) - lowered
    return down, general, gone


def specialise_class(graph: np.ndarray, orig: np.ndarray, start: tuple[int, ...], perms: list, reach: dict, parents: dict, m: int, least: int, entry_least: int, top: bool = True, rest: bool = True, dedupe: str = "canonical", weight: np.ndarray | None = None) -> tuple[list[tuple], dict]:
    """All of step 3 for one class in memory: (kept (vector, support), counters).

    graph: graph of each occurrence, weight: graphs that it stands for (1); orig: original labels, a row per occurrence.  Occurrence sets are bit arrays over
    the occurrences in graph order; a vector's set is its predecessor's, cut by the set of the new label.  The walk goes in
    depth, so the sets of one path are held at a time.
    """
    order = np.argsort(graph, kind="stable")
    graph, orig = graph[order], orig[order]
    begin = np.flatnonzero(np.concatenate(([True], graph[1:] != graph[:-1])))
    weight = np.ones(len(begin), dtype=np.int64) if weight is None else weight[order][begin]

    def support(bits: np.ndarray) -> int:
        return int(weight[np.logical_or.reduceat(bits, begin)].sum())

    sets: list[dict[int, np.ndarray]] = []
    steps: list[dict[int, list[int]]] = []
    up: list[dict[int, list[int]]] = []
    out_of: list[set[int]] = []
    n = dict.fromkeys(COUNTERS, 0)
    canonical = dedupe == "canonical"
    for pos in range(orig.shape[1]):
        values, inverse = np.unique(orig[:, pos], return_inverse=True)
        above: dict[int, list[int]] = {}
        for k, o in enumerate(values.tolist()):
            for a in reach.get(o, ()):
                above.setdefault(a, []).append(k)
        own = {}
        for a, ks in above.items():
            hit = np.zeros(len(values), dtype=bool)
            hit[ks] = True
            bits = hit[inverse]
            if support(bits) >= entry_least:
                own[a] = bits
        down, general, gone = _position({a: int(b.sum()) for a, b in own.items()}, parents, top, rest, canonical, n)
        sets.append(own)
        steps.append(down)
        up.append(general)
        out_of.append(gone)
    everything = np.ones(len(graph), dtype=bool)
    found: dict[tuple, int] = {start: support(everything)}
    shown: set[tuple] = set()  # vectors that a vector made from them proves over-general

    def below(vec: tuple, last: int):
        for pos in range(last if canonical else 0, len(vec)):
            for child in steps[pos].get(vec[pos], ()):
                yield pos, child

    path = [(start, everything, below(start, 0))]
    while path:
        vec, bits, onward = path[-1]
        step = next(onward, None)
        if step is None:
            path.pop()
            continue
        pos, child = step
        n["and_operations"] += 1
        new = (*vec[:pos], child, *vec[pos + 1 :])
        if not canonical and new in found:
            n["duplicates"] += 1
            continue
        cut_bits = bits & sets[pos][child]
        k = support(cut_bits)
        if k == found[vec]:
            shown.add(vec)
        if k >= least or not canonical:
            found[new] = k
        if k >= least:
            path.append((new, cut_bits, below(new, pos)))
    return _kept(found, shown, up, out_of, perms, m, n), n


def _kept(found: dict[tuple, int], shown: set[tuple], up: list[dict], out_of: list[set], perms: list, m: int, n: dict) -> list[tuple]:
    """Of the vectors found for a class those that are frequent, no copies and not over-general; counted in n."""
    found = {v: k for v, k in found.items() if k >= m}
    gone = {g for v, k in found.items() for pos, x in enumerate(v) for p in up[pos].get(x, ()) if found.get(g := (*v[:pos], p, *v[pos + 1 :])) == k}
    n["vectors"] = len(found)
    kept = []
    for v, k in found.items():
        if perms and v != min(tuple(v[i] for i in p) for p in perms):
            n["copies"] += 1
        elif any(x in out_of[pos] for pos, x in enumerate(v)):
            n["overgeneral"] += 1
        elif v in gone:
            n["overgeneral"] += 1
            n["hidden"] += v not in shown
        else:
            kept.append((v, k))
    return kept


def specialise_small(occ: DataFrame, starts: dict[int, tuple], perms: dict[int, list], reach: dict, parents: dict, least: dict[int, tuple[int, int, int]], top: bool = True, rest: bool = True, dedupe: str = "canonical") -> DataFrame:
    """Step 3 for classes of bounded size, a task per class: (cid, vec, support_cnt) and a row of counters per class.

    least: per class the graphs of a pattern, of a vector to go on from, and of a label of the index.
    The counters come as rows with vec in the order of COUNTERS and support_cnt -1.
    """
    spark = occ.sparkSession
    ship(spark)
    held = spark.sparkContext.broadcast((starts, perms, reach, parents, least))

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        starts, perms, reach, parents, least = held.value
        cid = int(frame["cid"].iloc[0])
        kept, counts = specialise_class(frame["graph_id"].to_numpy(), np.array(frame["orig"].tolist()), starts[cid], perms.get(cid, []), reach, parents, *least[cid], top, rest, dedupe, frame["w"].to_numpy())
        rows = [(cid, list(v), n) for v, n in kept]
        rows.append((cid, [counts[k] for k in COUNTERS], -1))
        return pd.DataFrame(rows, columns=["cid", "vec", "support_cnt"])

    # equal label vectors in one graph count once
    return weighted(occ).select("cid", "graph_id", "w", "orig").distinct().groupBy("cid").applyInPandas(run, VECTORS)


#: Different label vectors over all large classes, and vectors asked for in a round, that may travel.
MAX_KINDS, MAX_ASKED = 200_000, 1_000_000
#: Occurrences, as numbers of label vectors, that a task counts over at a time.
AT_ONCE = 2_000_000


@dataclass
class Coded:
    """Occurrences of large classes: a row per class and graph with the numbers of the label vectors that the graph has."""

    kinds: dict[int, np.ndarray]  # class -> its different label vectors
    rows: DataFrame  # cid, w, codes


def coded(occ: DataFrame, sizes: dict[int, int]) -> Coded | None:
    """The occurrences (cid, graph_id, w, orig; each once) with numbers for label vectors; None where these are too many to travel."""
    spark = occ.sparkSession
    met = occ.select("cid", "orig").distinct().limit(MAX_KINDS + 1).collect()
    if len(met) > MAX_KINDS:
        return None
    of: dict[int, list] = {}
    for r in met:
        of.setdefault(r["cid"], []).append(r["orig"])
    number = [(cid, orig, k) for cid, origs in of.items() for k, orig in enumerate(origs)]
    columns = {"cid": pa.array([x[0] for x in number], pa.int32()), "orig": pa.array([x[1] for x in number], pa.list_(pa.int32())), "code": pa.array([x[2] for x in number], pa.int32())}
    table = F.broadcast(spark.createDataFrame(pa.table(columns)))
    parts = {cid: 1 + sizes[cid] // AT_ONCE for cid in of}
    split = F.broadcast(spark.createDataFrame(list(parts.items()), "cid int, parts int"))
    # a class goes to few tasks, so that these ask their vectors of many rows at a time
    dealt = occ.join(table, ["cid", "orig"]).join(split, "cid").select("cid", F.pmod(F.xxhash64("graph_id"), "parts").cast("int").alias("shard"), "graph_id", "w", "code")
    rows = dealt.repartition(min(2000, max(16, 2 * sum(parts.values()))), "cid", "shard").groupBy("cid", "shard", "graph_id", "w").agg(F.collect_list("code").alias("codes"))
    return Coded({cid: np.array(origs, dtype=np.int64) for cid, origs in of.items()}, cut(rows.select("cid", "w", "codes"), "coded"))


def _variants(kinds: np.ndarray, perms: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(label vectors, first, number): every order that a symmetry gives to each vector, and where a vector's begin."""
    out, first, number = [], [], []
    for v in kinds.tolist():
        own = sorted({tuple(v[i] for i in p) for p in perms} | {tuple(v)})
        first.append(len(out))
        number.append(len(own))
        out += own
    return np.array(out, dtype=np.int64), np.array(first), np.array(number)


def _supports(table: Coded, asked: dict[int, list[tuple]], perms: dict[int, list], reach: dict[int, set]) -> dict[tuple[int, int], int]:
    """{(cid, k): graphs} of the vectors asked for, -1 standing for any label; one of those that a symmetry makes alike is counted."""
    unlike: dict[int, dict[tuple, int]] = {}
    place: dict[int, list[int]] = {}
    for cid, vecs in asked.items():
        own, orders = unlike.setdefault(cid, {}), perms.get(cid, [])
        orders = orders if len(orders) <= 24 else []
        place[cid] = [own.setdefault(min((tuple(v[i] for i in p) for p in orders), default=v), len(own)) for v in vecs]
    counts = _asked(table, {c: np.array(list(v), dtype=np.int64) for c, v in unlike.items()}, perms, reach)
    return {(cid, k): counts[cid, at] for cid, places in place.items() for k, at in enumerate(places) if (cid, at) in counts}


def _asked(table: Coded, asked: dict[int, np.ndarray], perms: dict[int, list], reach: dict[int, set]) -> dict[tuple[int, int], int]:
    """The same of rows of an array per class."""
    spark = table.rows.sparkSession
    held = spark.sparkContext.broadcast((asked, {c: table.kinds[c] for c in asked}, {c: perms.get(c, []) for c in asked}, reach))

    def counter(cid: int):
        asked, kinds, perms, reach = held.value
        orig, first, number = _variants(kinds[cid], perms[cid])
        order = np.lexsort(asked[cid].T[::-1])
        vecs = asked[cid][order]
        total = np.zeros(len(vecs), dtype=np.int64)
        has: dict[tuple, np.ndarray] = {}

        def member(pos: int, label: int) -> np.ndarray:
            if (pos, label) not in has:
                values, inverse = np.unique(orig[:, pos], return_inverse=True)
                has[pos, label] = np.array([label in reach[o] for o in values.tolist()])[inverse]
            return has[pos, label]

        def walk(pos: int, a: int, b: int, code: np.ndarray, row: np.ndarray, w: np.ndarray) -> None:
            if not len(code):
                return
            if pos == vecs.shape[1]:
                total[a:b] += w[row[np.concatenate(([True], row[1:] != row[:-1]))]].sum()
                return
            cuts = [a, *(a + 1 + np.flatnonzero(vecs[a + 1 : b, pos] != vecs[a : b - 1, pos])).tolist(), b]
            for lo, hi in zip(cuts, cuts[1:], strict=False):
                label = int(vecs[lo, pos])
                if label < 0:
                    walk(pos + 1, lo, hi, code, row, w)
                else:
                    hit = member(pos, label)[code]
                    walk(pos + 1, lo, hi, code[hit], row[hit], w)

        def add(w: np.ndarray, size: np.ndarray, code: np.ndarray) -> None:
            k = number[code]
            row = np.repeat(np.repeat(np.arange(len(size), dtype=np.int32), size), k)
            code = (np.repeat(first[code] - (np.cumsum(k) - k), k) + np.arange(k.sum())).astype(np.int32)
            walk(0, 0, len(vecs), code, row, w)

        return add, order, total

    def run(batches):
        counters: dict[int, tuple] = {}
        waiting: dict[int, list] = {}

        def flush(cid: int) -> None:
            parts = waiting.pop(cid)
            if cid not in counters:
                counters[cid] = counter(cid)
            counters[cid][0](*(np.concatenate(x) for x in zip(*parts, strict=True)))

        for batch in batches:
            cids, weights, lists = (batch.column(k) for k in range(3))
            cids = np.asarray(cids)
            for cid in np.unique(cids).tolist():
                if cid not in held.value[0]:
                    continue
                own = np.flatnonzero(cids == cid)
                column = lists.take(pa.array(own))
                waiting.setdefault(cid, []).append((np.asarray(weights)[own], np.asarray(column.value_lengths()), np.asarray(column.flatten())))
                if sum(len(x[2]) for x in waiting[cid]) >= AT_ONCE:
                    flush(cid)
        for cid in list(waiting):
            flush(cid)
        for cid, (_, order, total) in counters.items():
            met = np.flatnonzero(total)
            for at in range(0, len(met), 50_000):
                part = met[at : at + 50_000]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), cid), pa.int32()), pa.array(order[part], pa.int32()), pa.array(total[part], pa.int64())], names=["cid", "k", "n"])

    counted = table.rows.mapInArrow(run, "cid int, k int, n long").groupBy("cid", "k").agg(F.sum("n").alias("n")).collect()  # at most a row per vector asked
    return {(r["cid"], r["k"]): r["n"] for r in counted}


def specialise_coded(table: Coded, starts: dict[int, tuple[tuple, int]], perms: dict[int, list], reach: dict[int, list], parents: dict, least: dict[int, tuple[int, int, int]], top: bool = True, rest: bool = True) -> tuple[list[tuple], dict] | None:
    """All of step 3 for large classes in rounds: (kept (cid, vector, support), counters); None if a round asks too much.

    The driver walks the vectors as ``specialise_class`` does; their graphs are counted by tasks, over rows of numbers.  starts:
    the class vector and its graphs.  Labels of equal occurrences are those that the same label vectors have.
    """
    ship(table.rows.sparkSession)
    reach = {x: set(above) for x, above in reach.items()}
    n = dict.fromkeys(COUNTERS, 0)
    singles: dict[int, list[tuple]] = {}
    n_occ: dict[tuple, dict[int, int]] = {}
    for cid, (start, _) in starts.items():
        orig = _variants(table.kinds[cid], perms.get(cid, []))[0]
        for pos in range(len(start)):
            own = n_occ[cid, pos] = {}
            for o, k in zip(*(x.tolist() for x in np.unique(orig[:, pos], return_counts=True)), strict=True):
                for a in reach[o]:
                    own[a] = own.get(a, 0) + k
            singles.setdefault(cid, []).extend((*[-1] * pos, a, *[-1] * (len(start) - pos - 1)) for a in own)
    counts = _supports(table, singles, perms, reach)
    walks = {}
    for cid, (start, support) in starts.items():
        own = [{} for _ in start]
        for k, vec in enumerate(singles[cid]):
            (pos,) = (p for p, x in enumerate(vec) if x >= 0)
            if counts.get((cid, k), 0) >= least[cid][2]:
                own[pos][vec[pos]] = n_occ[cid, pos][vec[pos]]
        steps, up, out_of = zip(*(_position(x, parents, top, rest, True, n) for x in own), strict=True)
        walks[cid] = (steps, up, out_of, {start: support}, set())
    frontier = [(cid, start, 0) for cid, (start, _) in starts.items()]
    while frontier:
        asked: dict[int, list[tuple]] = {}
        for cid, vec, last in frontier:
            for pos in range(last, len(vec)):
                for child in walks[cid][0][pos].get(vec[pos], ()):
                    asked.setdefault(cid, []).append(((*vec[:pos], child, *vec[pos + 1 :]), pos, vec))
        tried = sum(map(len, asked.values()))
        n["and_operations"] += tried
        if tried > MAX_ASKED:
            return None
        if not asked:
            break
        counts = _supports(table, {c: [x[0] for x in v] for c, v in asked.items()}, perms, reach)
        frontier = []
        for cid, made in asked.items():
            found, shown = walks[cid][3:]
            for k, (new, pos, vec) in enumerate(made):
                support = counts.get((cid, k), 0)
                if support == found[vec]:
                    shown.add(vec)
                if support >= least[cid][1]:
                    found[new] = support
                    frontier.append((cid, new, pos))
    kept = [(cid, list(v), k) for cid, (_, up, out_of, found, shown) in walks.items() for v, k in _kept(found, shown, up, out_of, perms.get(cid, []), least[cid][0], n)]
    return kept, n
