"""The class-first miner: relabel, mine classes once, specialise them from their occurrences."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field, replace

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import PATTERNS, GraphDb
from ..shipping import ship
from ..storage import cut
from ..taxonomy import Local, Taxonomy, most_general, sendable
from . import fold, growth, occindex, specialize
from .walkcode import automorphisms, edges_of, labels_of, smallest_code


@dataclass(frozen=True)
class Enhancements:
    """Switches of the efficiency measures; all off is the plain class-first baseline.

    descend_cut: stop below an infrequent child (off: vectors of any support are made, and cut at the end);
    taxonomy_cut: drop globally infrequent labels first; start_lower: contract the class labels of a class;
    contract: contract the other labels; index_cut: leave labels infrequent at a position out of the index.
    Each acts by itself, and the result is the same under all settings.
    """

    descend_cut: bool = True
    taxonomy_cut: bool = True
    start_lower: bool = True
    contract: bool = True
    index_cut: bool = True


ALL = Enhancements()
NONE = Enhancements(False, False, False, False, False)


@dataclass
class RunStats:
    method: str
    values: dict = field(default_factory=dict)

    def add(self, **values) -> None:
        self.values |= values

    def frame(self, spark) -> DataFrame:
        rows = [(self.method, k, float(v)) for k, v in self.values.items() if isinstance(v, (int, float, bool))]
        return spark.createDataFrame(rows, "run_id string, metric string, value double")


@dataclass
class Mined:
    """Classes of a run with what step 3 needs."""

    codes: dict[int, tuple]
    counts: dict[int, int]
    occ: DataFrame  # cid, graph_id, w, vmap, orig; lvl where edges have it
    stats: growth.GrowthStats


def global_label_support(vertices: DataFrame, tax: Taxonomy) -> DataFrame:
    """(label_id, n_graphs): graphs in which a label, or a descendant, occurs."""
    return (
        vertices.select("graph_id", "label").distinct().join(sendable(tax, tax.closure()), "label").select("graph_id", F.col("anc").alias("label_id")).distinct().groupBy("label_id").agg(F.count(F.lit(1)).alias("n_graphs"))
    )


def mine_classes(db: GraphDb, tax: Taxonomy, m: int, max_edges: int | None = None, row_budget: int | None = None, enumerator: str = "walk", chunk_rows: int | None = None) -> Mined:
    """Step 1 and step 2: every frequent connected skeleton on most general labels, with all occurrences."""
    vertices = most_general(db.vertices, tax).select("graph_id", "vid", F.col("root").alias("mine"), F.col("label").alias("orig"))
    if enumerator == "join":
        from .baselines import join_levels

        levels, stats = join_levels(cut(vertices, "mine-vertices"), db, m, max_edges, row_budget)
    else:
        levels, stats = growth.mine(growth.half_edges(vertices, db.edges, db.directed), m, max_edges, row_budget=row_budget, chunk_rows=chunk_rows)
    return _mined_classes(levels, stats, db)


def _mined_classes(levels: list, stats: growth.GrowthStats, db: GraphDb) -> Mined:
    codes, counts, occ = {}, {}, None
    lvl = ["lvl"] if "lvl" in db.edges.columns else []
    for level in levels:
        codes |= level.codes
        counts |= level.counts
        rows = occindex.weighted(level.embeddings).select("cid", "graph_id", "w", "vmap", "orig", *lvl)
        occ = rows if occ is None else occ.unionByName(rows)
    if occ is None:
        occ = db.vertices.sparkSession.createDataFrame([], "cid int, graph_id long, w long, vmap array<int>, orig array<int>" + ", lvl int" * len(lvl))
    return Mined(codes, counts, occ, stats)


def symmetries(spark, codes: dict[int, tuple]) -> DataFrame:
    rows = [(cid, [list(p) for p in a]) for cid, c in codes.items() if len(a := automorphisms(c)) > 1]
    return spark.createDataFrame(rows, "cid int, perms array<array<int>>")


def render(vectors: DataFrame, codes: dict[int, tuple], tax: Taxonomy, n_graphs: int) -> DataFrame:
    """PatternSet rows from (cid, vec, support_cnt); a pattern's id and code depend on the pattern alone.

    Only result rows pass here: each is put into its canonical order by a search of pattern size.
    """
    spark = vectors.sparkSession
    ship(spark)
    held = spark.sparkContext.broadcast({cid: tuple(edges_of(c)) for cid, c in codes.items()})
    shape = "edges array<struct<i:int,j:int,elabel:int,dir:int>>"

    def run(frames):
        for frame in frames:
            rows = []
            for cid, vec, n in zip(frame["cid"], frame["vec"], frame["support_cnt"], strict=True):
                code = smallest_code(tuple(int(x) for x in vec), held.value[cid])
                rows.append((cid, labels_of(code), n, [{"i": i, "j": j, "elabel": el, "dir": d} for i, j, el, d in edges_of(code)]))
            yield pd.DataFrame(rows, columns=["cid", "vec", "support_cnt", "edges"])

    ordered = vectors.select("cid", "vec", "support_cnt").mapInPandas(run, f"cid int, vec array<int>, support_cnt long, {shape}")
    names = tax.labels.select(F.col("label_id").alias("l"), "name", "is_artificial")
    flat = ordered.select("cid", "vec", "support_cnt", "edges", F.posexplode("vec").alias("pos", "l")).join(sendable(tax, names), "l")
    named = flat.groupBy("cid", "vec", "support_cnt", "edges").agg(
        F.transform(F.array_sort(F.collect_list(F.struct("pos", "name"))), lambda x: x["name"]).alias("labels"), F.max("is_artificial").alias("artificial")
    )
    shown = F.concat(
        F.lit("["), F.array_join("labels", " | "), F.lit("] "),
        F.array_join(F.transform("edges", lambda e: F.concat(e["i"].cast("string"), F.when(e["dir"] > 0, ">").otherwise("-"), e["j"].cast("string"), F.lit(":"), e["elabel"].cast("string"))), ", "),
    )
    return (
        named.where("not artificial")
        .withColumn("code", shown)
        .select(
            F.sha2("code", 256).alias("pattern_id"), F.col("cid").cast("long").alias("class_id"), F.size("vec").alias("n_nodes"), F.size("edges").alias("n_edges"),
            "edges", "labels", "code", "support_cnt", F.round(F.col("support_cnt") / F.lit(float(n_graphs)), 6).alias("support"),
        )
    )


#: A class of at most so many occurrences, equal ones of a graph folded, is specialised by one task, in memory.
SMALL_CLASS = 100_000


def mine(db: GraphDb, tax: Taxonomy, eps: float, enh: Enhancements = ALL, max_edges: int | None = None, physical: str = "auto", row_budget: int | None = None, enumerator: str = "walk", small_class: int = SMALL_CLASS, chunk_rows: int | None = None, dedupe: str = "canonical", classes: Mined | None = None) -> tuple[DataFrame, RunStats]:
    """All frequent patterns that are not over-general, and the run's statistics.

    physical: 'rows' keeps occurrences as rows of distributed tables; 'bitmap' intersects bit sets per shard of graphs;
    'auto' specialises classes of up to ``small_class`` occurrences in one task each, and larger ones by bit sets, or as rows
    where a round's frontier is too large.  chunk_rows grows levels of more embeddings in parts.  dedupe: see ``specialize``.
    classes: what ``mine_classes`` has found for the same database, taxonomy and threshold, to be specialised again.
    """
    return _mine(db, tax, db.min_count(eps), eps, enh, max_edges, physical, row_budget, enumerator, small_class, chunk_rows, dedupe, classes)


@dataclass
class Prepared:
    """Classes and occurrences at a threshold, from which this and all higher thresholds are specialised."""

    db: GraphDb
    tax: Taxonomy
    supports: dict[int, int] | None  # graphs of each label, where the database was folded
    mined: Mined
    occ: DataFrame  # cid, graph_id, w, orig: each once; of the orders that a symmetry makes alike the smallest
    sizes: dict[int, int]
    perms: dict[int, list]
    told: dict  # for the run's statistics
    coded: dict = field(default_factory=dict)


def _prepared(db, tax, m, enh, max_edges, row_budget=None, enumerator="walk", chunk_rows=None, classes=None) -> Prepared:
    tax = tax.unify_roots()
    at = time.perf_counter()
    # a run with a row budget is compared by the rows of the unfolded database
    folded = fold.fold(db, tax, m) if enh.taxonomy_cut and classes is None and enumerator == "walk" and row_budget is None else None
    told = {"step1_s": time.perf_counter() - at}
    at = time.perf_counter()
    if folded:
        tax = folded.tax
        mined = _mined_classes(*growth.mine(folded.half, m, max_edges, chunk_rows=chunk_rows), db)
    else:
        mined = classes or mine_classes(db, tax, m, max_edges, row_budget, enumerator, chunk_rows)
    perms = {cid: a for cid, c in mined.codes.items() if 1 < len(a := automorphisms(c))}
    occ = occindex.weighted(mined.occ)
    few = {cid: a for cid, a in perms.items() if len(a) <= FEW_ORDERS}
    if few:
        # all orders of a symmetric class are there, so one of them tells the others
        occ = occ.join(F.broadcast(_orders(db.vertices.sparkSession, few)), "cid", "left").withColumn("orig", F.coalesce(F.array_min(_reordered("orig", "perms")), F.col("orig")))
    # equal label vectors in one graph count once, so step 3 reads them folded
    lowest = [F.min(c).alias(c) for c in occ.columns if c == "lvl"]
    occ = cut(occ.groupBy("cid", "graph_id", "w", "orig").agg(F.count(F.lit(1)).alias("k"), *lowest), "occurrences")
    rows = occ.groupBy("cid").agg(F.sum(F.col("k") * F.col("w")).alias("occ"), F.count(F.lit(1)).alias("n")).collect()  # a row per class
    n_occ = sum(r["occ"] for r in rows)
    told |= dict(step2_s=time.perf_counter() - at, classes=len(mined.codes), occurrences=n_occ, iso_tests=n_occ, scans=mined.stats.scans, not_minimal=mined.stats.not_minimal, budget_exceeded=mined.stats.budget_exceeded)
    return Prepared(db, tax, folded and folded.supports, mined, occ.drop("k"), {r["cid"]: r["n"] for r in rows}, few, told)


#: Classes of at most so many symmetries keep one order of each occurrence's labels.
FEW_ORDERS = 24


def _orders(spark, perms: dict[int, list]) -> DataFrame:
    return spark.createDataFrame([(cid, [list(p) for p in a]) for cid, a in perms.items()], "cid int, perms array<array<int>>")


def _reordered(array: str, perms: str):
    return F.transform(perms, lambda p: F.transform(p, lambda i: F.element_at(array, i + 1)))


def _every_order(occ: DataFrame, perms: dict[int, list]) -> DataFrame:
    """Occurrences with all orders of their labels that symmetries give."""
    if not perms:
        return occ
    every = occ.join(F.broadcast(_orders(occ.sparkSession, perms)), "cid", "left").withColumn("orig", F.explode(F.coalesce(_reordered("orig", "perms"), F.array("orig"))))
    return every.select("cid", "graph_id", "w", "orig").distinct()


def _mine(db, tax, m, eps, enh, max_edges, physical, row_budget, enumerator, small_class, chunk_rows=None, dedupe="canonical", classes=None) -> tuple[DataFrame, RunStats]:
    return _specialised(_prepared(db, tax, m, enh, max_edges, row_budget, enumerator, chunk_rows, classes), lambda _: m, m, eps, enh, physical, small_class, dedupe)


def _specialised(prep: Prepared, least_of, lowest: int, eps, enh, physical="auto", small_class=SMALL_CLASS, dedupe="canonical") -> tuple[DataFrame, RunStats]:
    """Step 3; least_of gives the least number of graphs under a most general label, ``lowest`` the smallest of these."""
    db, tax, mined = prep.db, prep.tax, prep.mined
    spark = db.vertices.sparkSession
    run = RunStats("class_first" if enh != NONE else "plain_class_first", {"eps": eps, "min_count": lowest, "n_graphs": db.n_graphs})
    at = time.perf_counter()
    work = tax
    if prep.supports is not None:
        top = {x: next(a for a in above if not tax.local().parents.get(a)) for x, above in tax.local().reach().items()}
        work = _kept_labels(tax, {x for x, n in prep.supports.items() if n >= least_of(top[x])})
        run.add(labels_kept=len(work.local().names))
    elif enh.taxonomy_cut:
        frequent = cut(global_label_support(db.vertices, tax).where(F.col("n_graphs") >= lowest).select("label_id"), "frequent-labels")
        work = tax.restricted(frequent)
        if work.local() is not None:
            run.add(labels_kept=len(work.local().names))
    m_of = {cid: m for cid, c in mined.codes.items() if mined.counts[cid] >= (m := least_of(labels_of(c)[0]))}
    run.add(**prep.told | {"step1_s": prep.told["step1_s"] + time.perf_counter() - at, "classes": len(m_of)})
    if not m_of:
        empty = spark.createDataFrame([], specialize.VECTORS)
        run.add(pattern_count=0, artificial=0, **dict.fromkeys(specialize.COUNTERS, 0))
        return render(empty, {}, tax, max(1, db.n_graphs)), run
    at = time.perf_counter()
    least = {cid: (m, m if enh.descend_cut else 1, m if enh.index_cut else 1) for cid, m in m_of.items()}
    lower = (enh.start_lower, enh.contract)
    local, work_local = tax.local(), work.local()
    here = local is not None and work_local is not None
    in_memory = {c for c in m_of if prep.sizes[c] * len(prep.perms.get(c, [0])) <= small_class} if physical == "auto" and here else set()
    # labels that the taxonomy cut has dropped still lead up to those that it kept
    reach = {x: [a for a in above if a in work_local.names] for x, above in local.reach().items()} if here else {}
    kept, counters = None, dict.fromkeys(specialize.COUNTERS, 0)
    if in_memory:
        perms = {c: a for c in in_memory if len(a := automorphisms(mined.codes[c])) > 1}
        occ = _every_order(_only(prep, in_memory), {c: a for c, a in prep.perms.items() if c in in_memory})
        done = cut(specialize.specialise_small(occ, {c: tuple(labels_of(mined.codes[c])) for c in in_memory}, perms, reach, work_local.parents, {c: least[c] for c in in_memory}, *lower, dedupe), "vectors")
        sums = done.where("support_cnt < 0").agg(*[F.coalesce(F.sum(F.element_at("vec", k + 1)), F.lit(0)).alias(c) for k, c in enumerate(specialize.COUNTERS)]).first()
        counters = sums.asDict()
        kept = done.where("support_cnt >= 0")
    large = set(m_of) - in_memory
    if large and physical == "auto" and dedupe == "canonical" and here:
        if small_class not in prep.coded:
            chosen = {c for c in prep.sizes if c in large or c not in in_memory and prep.sizes[c] * len(prep.perms.get(c, [0])) > small_class}
            prep.coded[small_class] = specialize.coded(_only(prep, chosen), {c: prep.sizes[c] for c in chosen})
        table = prep.coded[small_class]
        starts = {c: (tuple(labels_of(mined.codes[c])), mined.counts[c]) for c in large}
        symmetric = {c: a for c in large if len(a := automorphisms(mined.codes[c])) > 1}
        done = table and specialize.specialise_coded(table, starts, symmetric, reach, work_local.parents, {c: least[c] for c in large}, *lower)
        if done:
            for k, v in done[1].items():
                counters[k] += v
            rest = spark.createDataFrame(done[0], specialize.VECTORS)
            kept = rest if kept is None else kept.unionByName(rest)
            large = set()
    by_least: dict[tuple, set] = {}
    for c in large:
        by_least.setdefault(least[c], set()).add(c)
    for (m, go_on, entry_least), cids in by_least.items():
        rest = _by_tables(prep, cids, work, m, go_on, entry_least, enh, physical, small_class, dedupe, counters)
        kept = rest if kept is None else kept.unionByName(rest)
    patterns = cut(render(kept, mined.codes, tax, db.n_graphs), "patterns")
    n_kept = patterns.count()
    artificial = counters["vectors"] - counters["copies"] - counters["overgeneral"] - n_kept
    run.add(step3_s=time.perf_counter() - at, pattern_count=n_kept, artificial=artificial, **counters)
    return patterns, run


def _only(prep: Prepared, cids: set[int]) -> DataFrame:
    """Occurrences of some classes."""
    return prep.occ if len(cids) == len(prep.sizes) else prep.occ.join(F.broadcast(_ids(prep.occ.sparkSession, cids)), "cid", "left_semi")


def _kept_labels(tax: Taxonomy, keep: set[int]) -> Taxonomy:
    own = tax.local()
    parents = {c: [p for p in ps if p in keep] for c, ps in own.parents.items() if c in keep}
    return Taxonomy.from_local(tax.spark, Local({x: n for x, n in own.names.items() if x in keep}, {c: ps for c, ps in parents.items() if ps}, own.artificial & keep))


def _by_tables(prep: Prepared, cids: set[int], work: Taxonomy, m, least, entry_least, enh, physical, small_class, dedupe, counters: dict) -> DataFrame:
    """Step 3 of large classes from tables of their index entries; adds to counters."""
    tax, mined = prep.tax, prep.mined
    spark = prep.occ.sparkSession
    occ = _every_order(_only(prep, cids), {c: a for c, a in prep.perms.items() if c in cids})
    index_tax = _over(work, tax) if enh.taxonomy_cut else tax
    entry = cut(occindex.entries(occ, index_tax, entry_least), "entries")
    link = cut(occindex.links(entry, work, enh.start_lower, enh.contract), "links")
    counters["index_labels"] += entry.count()
    above = link.where("suppressed and child < 0").join(_tops(entry, work), ["cid", "pos", "label"], "left").agg(F.count("is_top"), F.count(F.lit(1))).first()
    counters["lowered"] += above[0]
    counters["contracted"] += above[1] - above[0]
    codes = {c: mined.codes[c] for c in cids}
    starts = spark.createDataFrame([(cid, labels_of(c), mined.counts[cid]) for cid, c in codes.items()], specialize.VECTORS)
    own: dict = {}
    vectors = _enumerated(occ, starts, link, index_tax, tax, least, own, physical, dedupe, max(prep.sizes[c] for c in cids), small_class)
    for k, v in own.items():
        counters[k] += v
    flagged = cut(specialize.judged(vectors.where(F.col("support_cnt") >= m), starts, link, symmetries(spark, codes)), "vectors")
    sums = flagged.agg(F.count(F.lit(1)).alias("vectors"), F.count_if("copy").alias("copies"), F.count_if(~F.col("copy") & F.col("over")).alias("overgeneral"), F.count_if(~F.col("copy") & F.col("hidden")).alias("hidden")).first()
    for k, v in sums.asDict().items():
        counters[k] += v
    return flagged.where("not copy and not over").select("cid", "vec", "support_cnt")


def mine_supports(db: GraphDb, tax: Taxonomy, supports: list[float], max_edges: int | None = None, small_class: int = SMALL_CLASS) -> list[tuple[DataFrame, RunStats]]:
    """``mine`` at several thresholds: graphs are read, and classes mined, at the lowest; each is specialised from these occurrences."""
    prep = _prepared(db, tax, db.min_count(min(supports)), ALL, max_edges)
    return [_specialised(prep, lambda _, m=db.min_count(e): m, db.min_count(e), e, ALL, small_class=small_class) for e in supports]


def mine_nested(db: GraphDb, tax: Taxonomy, eps: float, levels: list[int], max_edges: int | None = None, small_class: int = SMALL_CLASS) -> list[tuple[DataFrame, RunStats]]:
    """``mine`` of nested databases over the same vertices, each of the edges whose ``lvl`` is at most one of the levels.

    Graphs are read, and classes mined, with all edges; an occurrence is there from the level of its highest edge on.  The
    statistics of steps 1 and 2 are those of all edges.
    """
    m = db.min_count(eps)
    prep = _prepared(db, tax, m, ALL, max_edges)
    graphs = prep.occ.groupBy("cid", "graph_id", "w").agg(F.min("lvl").alias("lvl")).groupBy("cid", "lvl").agg(F.sum("w").alias("n")).collect()  # a row per class and level
    sizes = prep.occ.groupBy("cid", "lvl").agg(F.count(F.lit(1)).alias("n")).collect()  # so here

    def upto(level: int, rows: list) -> dict[int, int]:
        out = dict.fromkeys(prep.mined.codes, 0)
        for r in rows:
            out[r["cid"]] += r["n"] * (r["lvl"] <= level)
        return out

    def run(level: int) -> tuple[DataFrame, RunStats]:
        own = replace(prep, mined=replace(prep.mined, counts=upto(level, graphs)), occ=prep.occ.where(F.col("lvl") <= level).drop("lvl"), sizes=upto(level, sizes), coded={})
        return _specialised(own, lambda _: m, m, eps, ALL, small_class=small_class)

    with ThreadPoolExecutor(4) as pool:  # chains of small jobs
        return list(pool.map(run, levels))


def _enumerated(occ, starts, link, index_tax, tax, least, counters, physical, dedupe, largest, small_class) -> DataFrame:
    """Frequent vectors of large classes: bit sets where the taxonomy and each round's frontier can travel, else rows."""
    if physical == "bitmap" or physical == "auto" and dedupe == "canonical":
        try:
            return specialize.enumerate_bitsets(occ, starts, link, tax, least, max(16, -(-largest // max(1, small_class))), counters)
        except specialize.FrontierTooLarge:
            if physical == "bitmap":
                raise
            counters.clear()
    return specialize.enumerate_vectors(occ, starts, link, index_tax, least, counters, dedupe)


def _tops(entry: DataFrame, work: Taxonomy) -> DataFrame:
    """(cid, pos, label, is_top): labels of a position none of whose parents is there."""
    own = entry.select("cid", "pos", "label")
    up = sendable(work, work.isa.select(F.col("child").alias("label"), "parent"))
    under = own.join(up, "label").join(own.select("cid", "pos", F.col("label").alias("parent")), ["cid", "pos", "parent"], "left_semi").select("cid", "pos", "label").distinct()
    return own.join(under, ["cid", "pos", "label"], "left_anti").withColumn("is_top", F.lit(True))


def _ids(spark, cids: set[int]) -> DataFrame:
    return spark.createDataFrame([(c,) for c in sorted(cids)], "cid int")


def mine_groups(db: GraphDb, groups: DataFrame, tax: Taxonomy, eps: float, max_edges: int | None = None, enh: Enhancements = ALL, **options) -> tuple[DataFrame, dict[int, RunStats]]:
    """Many databases over one taxonomy in one run: patterns of each group of graphs, with a column ``grp``.

    groups: (graph_id, grp int), every graph in one group.  Each group gets its own copy of the taxonomy, whose labels
    are numbered apart; classes then never join groups, and one pass serves all, at the lowest of their least counts;
    step 3 takes each group's own.
    """
    spark = db.vertices.sparkSession
    tax = tax.unify_roots()
    local = tax.local()
    if local is None:
        raise ValueError("groups are mined over taxonomies with a local copy")
    step = max(local.names) + 1
    sizes = {r["grp"]: r["n"] for r in groups.groupBy("grp").agg(F.count(F.lit(1)).alias("n")).collect()}  # a row per group
    least = {g: GraphDb(db.vertices, db.edges, db.directed, n).min_count(eps) for g, n in sorted(sizes.items())}
    if not least:
        return spark.createDataFrame([], f"{PATTERNS}, grp int"), {}
    marked = db.vertices.join(groups, "graph_id")
    small_class = options.get("small_class", SMALL_CLASS)
    together = _group_part(db, marked, groups, tax, sizes, list(least))
    lowest = min(least.values())
    members = list(least)
    own = lambda label: least[members[label // step]] if label // step < len(members) else lowest
    prep = _prepared(*together, lowest, enh, max_edges)
    if prep.supports is not None or len(set(least.values())) == 1:
        patterns, run = _specialised(prep, own, lowest, eps, enh, small_class=small_class)
        return _of_groups(patterns, sizes), {lowest: run}
    # where graphs could not be folded, groups of one least count at a time
    out, runs = None, {}
    for m in sorted(set(least.values())):
        part, many = _group_part(db, marked, groups, tax, sizes, [g for g in members if least[g] == m])
        patterns, runs[m] = _mine(part, many, m, eps, enh, max_edges, "auto", None, "walk", small_class)
        patterns = _of_groups(patterns, sizes)
        out = patterns if out is None else out.unionByName(patterns)
    return out, runs


def _group_part(db: GraphDb, marked: DataFrame, groups: DataFrame, tax: Taxonomy, sizes: dict[int, int], members: list[int]) -> tuple[GraphDb, Taxonomy]:
    """The graphs of some groups, labelled from one copy of the taxonomy for each."""
    spark, local = db.vertices.sparkSession, tax.local()
    step = max(local.names) + 1
    names = {k * step + x: f"{g}\x1f{n}" for k, g in enumerate(members) for x, n in local.names.items()}
    parents = {k * step + c: [k * step + p for p in ps] for k in range(len(members)) for c, ps in local.parents.items()}
    many = Taxonomy.from_local(spark, Local(names, parents, {k * step + x for k in range(len(members)) for x in local.artificial}))
    place = F.broadcast(spark.createDataFrame([(g, k) for k, g in enumerate(members)], "grp int, k int"))
    vertices = marked.join(place, "grp").select("graph_id", "vid", (F.col("k") * step + F.col("label")).cast("int").alias("label"))
    edges = db.edges.join(groups.where(F.col("grp").isin(members)), "graph_id", "left_semi")
    return GraphDb(vertices, edges, db.directed, sum(sizes[g] for g in members), db.name, db.stats), many


def _of_groups(patterns: DataFrame, sizes: dict[int, int]) -> DataFrame:
    """Patterns with their group, read off their labels, and supports within it."""
    patterns = patterns.withColumn("grp", F.split_part(F.element_at("labels", 1), F.lit("\x1f"), F.lit(1)).cast("int"))
    patterns = patterns.withColumn("labels", F.transform("labels", lambda x: F.split_part(x, F.lit("\x1f"), F.lit(2))))
    patterns = patterns.withColumn("code", F.regexp_replace("code", "[0-9]+\x1f", "")).withColumn("pattern_id", F.sha2("code", 256))
    n_of = F.broadcast(patterns.sparkSession.createDataFrame(list(sizes.items()), "grp int, n long"))
    return patterns.join(n_of, "grp").withColumn("support", F.round(F.col("support_cnt") / F.col("n"), 6)).drop("n")


def _over(work: Taxonomy, tax: Taxonomy) -> Taxonomy:
    """work's labels as ancestors of all labels of tax: vertices of infrequent labels still count above."""
    joined = Taxonomy(work.labels, work.isa)
    keep = work.labels.select(F.col("label_id").alias("anc"))
    joined._closure = cut(tax.closure().join(keep, "anc", "left_semi").select("label", "anc", "dist"), "closure")
    return joined
