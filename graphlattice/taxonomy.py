"""Taxonomies: directed acyclic graphs of labels, child -> parent."""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .components import connected_components
from .storage import cut

LABELS = "label_id int, name string"
ISA = "child int, parent int"
#: A taxonomy of at most so many links is also held as a dictionary by tasks and the driver.
LOCAL_LINKS = 2_000_000
#: Up to so many links the closure is walked on the driver instead of joined in rounds.
SMALL_LINKS = 100_000


_ARROW = {"int": pa.int32(), "string": pa.string(), "bool": pa.bool_()}


def arrow_frame(spark: SparkSession, columns: dict[str, tuple[str, list]]) -> DataFrame:
    """A small table from columns {name: (int|string|bool, values)}."""
    return spark.createDataFrame(pa.table({n: pa.array(v, _ARROW[t]) for n, (t, v) in columns.items()}))


def _groups(pairs: list[tuple[int, int]]) -> list[list[int]]:
    """Sorted components of a few pairs."""
    parent: dict[int, int] = {}

    def top(x):
        while parent.setdefault(x, x) != x:
            parent[x] = x = parent[parent[x]]
        return x

    for a, b in pairs:
        p, q = top(a), top(b)
        parent[max(p, q)] = min(p, q)
    out = defaultdict(list)
    for x in sorted(parent):
        out[top(x)].append(x)
    return [out[g] for g in sorted(out)]


@dataclass
class Local:
    """A taxonomy of bounded size as dictionaries: names and parents by label id, ids of artificial labels."""

    names: dict[int, str]
    parents: dict[int, list[int]]
    artificial: set[int]
    _reach: dict[int, dict[int, int]] | None = None

    def reach(self) -> dict[int, dict[int, int]]:
        """Per label its ancestors, itself included, with the longest distance; raises on a cycle."""
        if self._reach is None:
            done: dict[int, dict[int, int]] = {}
            for start in self.names:
                todo = [start]
                while todo:
                    x = todo[-1]
                    missing = [p for p in self.parents.get(x, ()) if p not in done]
                    if x not in done and missing:
                        if len(todo) > len(self.names):
                            raise ValueError("the taxonomy has a cycle")
                        todo.append(missing[0])
                        continue
                    todo.pop()
                    if x not in done:
                        own = {x: 0}
                        for p in self.parents.get(x, ()):
                            for a, d in done[p].items():
                                own[a] = max(own.get(a, 0), d + 1)
                        done[x] = own
            self._reach = done
        return self._reach


class Taxonomy:
    """labels (label_id, name, is_artificial) and isa (child, parent)."""

    def __init__(self, labels: DataFrame, isa: DataFrame):
        self.spark = labels.sparkSession
        if "is_artificial" not in labels.columns:
            labels = labels.withColumn("is_artificial", F.lit(False))
        self.labels = labels
        self.isa = isa.select("child", "parent").distinct()
        self._closure: DataFrame | None = None
        self._local: Local | None = None
        self._asked = False

    @classmethod
    def of(cls, spark: SparkSession, parents: dict[str, list[str]]) -> Taxonomy:
        """From names: {label: [parents]}; a label without parents is a root."""
        names = sorted(set(parents) | {p for ps in parents.values() for p in ps})
        number = {n: i + 1 for i, n in enumerate(names)}
        return cls.from_local(spark, Local({number[n]: n for n in names}, {number[c]: sorted({number[p] for p in ps}) for c, ps in parents.items() if ps}, set()))

    @classmethod
    def from_local(cls, spark: SparkSession, local: Local) -> Taxonomy:
        labels = arrow_frame(spark, {"label_id": ("int", list(local.names)), "name": ("string", list(local.names.values())), "is_artificial": ("bool", [x in local.artificial for x in local.names])})
        links = [(c, p) for c, ps in local.parents.items() for p in ps]
        out = cls(labels, arrow_frame(spark, {"child": ("int", [x[0] for x in links]), "parent": ("int", [x[1] for x in links])}))
        out._local, out._asked = local, True
        return out

    def local(self) -> Local | None:
        """The taxonomy as dictionaries, if it has at most SMALL_LINKS labels and links; asked once."""
        if not self._asked:
            self._asked = True
            links = self.isa.limit(SMALL_LINKS + 1).collect()
            if len(links) <= SMALL_LINKS:
                labels = self.labels.select("label_id", "name", "is_artificial").limit(SMALL_LINKS + 1).collect()
                if len(labels) <= SMALL_LINKS:
                    parents: dict[int, list[int]] = defaultdict(list)
                    for r in links:
                        parents[r["child"]].append(r["parent"])
                    self._local = Local({r["label_id"]: r["name"] for r in labels}, {k: sorted(v) for k, v in parents.items()}, {r["label_id"] for r in labels if r["is_artificial"]})
        return self._local

    # -- checks -------------------------------------------------------------------------------------

    def cycle_labels(self) -> DataFrame:
        """Labels that lie on or below a cycle: what remains when roots are peeled off round by round."""
        left = cut(self.isa, "peel")
        while True:
            n = left.count()
            # a link may go when its parent has no parent left
            rest = cut(left.join(left.select(F.col("child").alias("parent")).distinct(), "parent", "left_semi").select("child", "parent"), "peel")
            if rest.count() == n:
                return rest.select(F.col("child").alias("label_id")).distinct()
            left = rest

    def validate(self) -> None:
        """Raise ValueError unless ids and names are unique, links join known labels, and there is no cycle."""
        if self.labels.groupBy("label_id").count().where("count > 1").union(self.labels.groupBy(F.col("name").alias("label_id")).count().where("count > 1").select(F.lit(0).alias("label_id"), "count")).limit(1).count():
            raise ValueError("a label id or name is not unique")
        ends = self.isa.select(F.col("child").alias("label_id")).union(self.isa.select("parent"))
        if not ends.join(self.labels, "label_id", "left_anti").isEmpty():
            raise ValueError("a link names an unknown label")
        if not self.cycle_labels().isEmpty():
            raise ValueError("the taxonomy has a cycle")

    # -- derived tables -------------------------------------------------------------------------------

    def closure(self) -> DataFrame:
        """(label, anc, dist): every label's ancestors, itself included, with the longest distance.

        Paths double in length each round, so the rounds are the logarithm of the depth.
        """
        if self._closure is None:
            local = self._local_closure()
            if local is not None:
                self._closure = local
                return local
            self._closure = self._by_inner()
            if self._closure is not None:
                return self._closure
            own = self.labels.select(F.col("label_id").alias("label"), F.col("label_id").alias("anc"), F.lit(0).alias("dist"))
            reach = cut(own.union(self.isa.select("child", "parent", F.lit(1))).groupBy("label", "anc").agg(F.max("dist").alias("dist")), "closure")
            size = reach.agg(F.count(F.lit(1)), F.sum("dist")).first()
            while True:
                step = reach.select(F.col("label").alias("mid"), F.col("anc").alias("top"), F.col("dist").alias("d2"))
                reach = cut(
                    reach.join(step, reach["anc"] == step["mid"]).select("label", F.col("top").alias("anc"), (F.col("dist") + F.col("d2")).alias("dist")).groupBy("label", "anc").agg(F.max("dist").alias("dist")),
                    "closure",
                )
                now = reach.agg(F.count(F.lit(1)), F.sum("dist")).first()
                if now == size:
                    break
                size = now
            self._closure = reach
        return self._closure

    def _local_closure(self) -> DataFrame | None:
        """The closure by a walk on the driver, for taxonomies that have a local copy; None for others."""
        local = self.local()
        if local is None:
            return None
        rows = [(x, a, d) for x, above in local.reach().items() for a, d in above.items()]
        columns = list(zip(*rows, strict=True)) if rows else [(), (), ()]
        return arrow_frame(self.spark, {n: ("int", list(c)) for n, c in zip(("label", "anc", "dist"), columns, strict=True)})

    def _by_inner(self) -> DataFrame | None:
        """The closure by one join, where the labels with children, of which there are few, have a local closure; else None."""
        ends = self.isa.select(F.col("parent").alias("label_id")).distinct()
        inner = self.isa.join(ends, F.col("child") == F.col("label_id"), "left_semi").limit(SMALL_LINKS + 1).collect()
        if len(inner) > SMALL_LINKS:
            return None
        ids = [r[0] for r in ends.limit(SMALL_LINKS + 1).collect()]
        if len(ids) > SMALL_LINKS:
            return None
        parents: dict[int, list[int]] = defaultdict(list)
        for r in inner:
            parents[r["child"]].append(r["parent"])
        reach = Local(dict.fromkeys(ids, ""), parents, set()).reach()
        rows = [(x, a, d) for x, above in reach.items() for a, d in above.items()]
        if len(rows) > 10 * SMALL_LINKS:
            return None
        above = F.broadcast(arrow_frame(self.spark, {n: ("int", [r[k] for r in rows]) for k, n in enumerate(("mid", "anc", "up"))}))
        own = self.labels.select(F.col("label_id").alias("label"), F.col("label_id").alias("anc"), F.lit(0).alias("dist"))
        up = self.isa.join(above, F.col("parent") == F.col("mid")).groupBy(F.col("child").alias("label"), "anc").agg((F.max("up") + 1).alias("dist"))
        return cut(own.union(up), "closure")

    def descendants(self) -> DataFrame:
        return self.closure().select(F.col("anc").alias("label"), F.col("label").alias("desc"), "dist")

    def levels(self, how: str = "longest") -> DataFrame:
        """(label, level): the number of labels on the longest (or shortest) path from a root, the root included."""
        if how == "longest":
            return self.closure().groupBy("label").agg((F.max("dist") + 1).alias("level"))
        if how != "shortest":
            raise ValueError("how must be 'longest' or 'shortest'")
        parents = self.local_parents()
        level: dict[int, int] = {}

        def of(x: int) -> int:
            if x not in level:
                level[x] = 1 + min((of(p) for p in parents.get(x, ())), default=0)
            return level[x]

        return self.spark.createDataFrame([(r["label_id"], of(r["label_id"])) for r in self.labels.select("label_id").toLocalIterator()], "label int, level int")

    def root_labels(self) -> DataFrame:
        return self.labels.join(self.isa, self.labels["label_id"] == self.isa["child"], "left_anti").select(F.col("label_id").alias("root"))

    def roots_of(self) -> DataFrame:
        """(label, root): every most general ancestor of a label."""
        if self.local() is not None:
            rows = [(x, a) for x, above in self._local.reach().items() for a in above if not self._local.parents.get(a)]
            return arrow_frame(self.spark, {"label": ("int", [r[0] for r in rows]), "root": ("int", [r[1] for r in rows])})
        return self.closure().join(F.broadcast(self.root_labels()), F.col("anc") == F.col("root"), "left_semi").select("label", F.col("anc").alias("root"))

    def unify_roots(self) -> Taxonomy:
        """Give every group of roots that share descendants, directly or in a chain, one artificial parent.

        Roots sharing a label form an edge; groups are the components, so that {r1, r2} and {r2, r3} become one.
        The groups of a large taxonomy are found by contraction, on distributed rows.
        """
        local = self.local()
        if local is not None:
            tops = [sorted(a for a in above if not local.parents.get(a)) for above in local.reach().values()]
            groups = _groups([(t[0], x) for t in tops for x in t[1:]])
            if not groups:
                return self
            free = max(local.names) + 1
            names = local.names | {free + k: f"*{g[0]}" for k, g in enumerate(groups)}
            parents = local.parents | {x: [free + k] for k, g in enumerate(groups) for x in g}
            return Taxonomy.from_local(self.spark, Local(names, parents, local.artificial | {free + k for k in range(len(groups))}))
        if self.root_labels().limit(2).count() < 2:
            return self
        of = self.roots_of()
        # the roots of a label form a chain from the first of them, so that pairs are never listed
        first = of.groupBy("label").agg(F.min("root").alias("a"))
        shared = of.join(first, "label").where("a < root").select("a", F.col("root").alias("b")).distinct()
        member = connected_components(shared)
        if member.isEmpty():
            return self
        group = member.groupBy("root").agg(F.min("node").alias("g"))
        links = member.join(group, "root").select("node", "g")
        free = self.labels.agg(F.max("label_id")).first()[0] + 1
        added = links.select((F.col("g") + F.lit(free)).cast("int").alias("label_id"), F.concat(F.lit("*"), "g").alias("name"), F.lit(True).alias("is_artificial")).distinct()
        labels = self.labels.select("label_id", "name", "is_artificial").union(added)
        return Taxonomy(labels, self.isa.union(links.select(F.col("node").cast("int").alias("child"), (F.col("g") + F.lit(free)).cast("int").alias("parent"))))

    def restricted(self, keep: DataFrame) -> Taxonomy:
        """The taxonomy of the labels in keep (label_id) alone."""
        local = self.local()
        if local is not None:
            kept = {r["label_id"] for r in keep.select("label_id").collect()} & set(local.names)  # at most the taxonomy
            parents = {c: [p for p in ps if p in kept] for c, ps in local.parents.items() if c in kept}
            return Taxonomy.from_local(self.spark, Local({x: n for x, n in local.names.items() if x in kept}, {c: ps for c, ps in parents.items() if ps}, local.artificial & kept))
        labels = self.labels.join(keep, "label_id", "left_semi")
        isa = self.isa.join(keep.select(F.col("label_id").alias("child")), "child", "left_semi").join(keep.select(F.col("label_id").alias("parent")), "parent", "left_semi")
        return Taxonomy(labels, isa)

    def local_parents(self) -> dict[int, list[int]]:
        """{child: [parents]} for tasks and the driver; raises when the taxonomy is too large to be sent around."""
        if self.local() is not None:
            return self._local.parents
        rows = self.isa.limit(LOCAL_LINKS + 1).collect()
        if len(rows) > LOCAL_LINKS:
            raise ValueError("the taxonomy has too many links for a local copy")
        out: dict[int, list[int]] = defaultdict(list)
        for r in rows:
            out[r["child"]].append(r["parent"])
        return {k: sorted(v) for k, v in out.items()}

    def with_unknown(self, vertices: DataFrame) -> tuple[Taxonomy, DataFrame]:
        """The taxonomy with one more root, and the vertices with that for every label that is null or unknown."""
        free = self.labels.agg(F.coalesce(F.max("label_id"), F.lit(0))).first()[0] + 1
        more = self.spark.createDataFrame([(free, "?", False)], "label_id int, name string, is_artificial boolean")
        known = sendable(self, self.labels.select(F.col("label_id").alias("label"), F.lit(True).alias("known")))
        told = vertices.join(known, "label", "left").withColumn("label", F.when(F.col("known"), F.col("label")).otherwise(F.lit(free)))
        return Taxonomy(self.labels.select("label_id", "name", "is_artificial").union(more), self.isa), told.select(*vertices.columns)

    def validate_over(self, vertices: DataFrame, mode: str = "fail") -> DataFrame:
        """Vertices whose label is null or unknown: raise ('fail') or leave them out ('drop_vertex')."""
        known = vertices.join(self.labels.select(F.col("label_id").alias("label")), "label", "left_semi")
        if mode == "drop_vertex":
            return known.select(*vertices.columns)
        bad = vertices.join(self.labels.select(F.col("label_id").alias("label")), "label", "left_anti")
        if not bad.isEmpty():
            raise ValueError("a vertex carries no label of the taxonomy")
        return vertices


def most_general(db_vertices: DataFrame, tax: Taxonomy) -> DataFrame:
    """vertices with ``root``, the one most general ancestor of the label; the label stays."""
    roots = tax.roots_of()
    return db_vertices.join(F.broadcast(roots) if tax.local() is not None or small(roots) else roots, "label").select("graph_id", "vid", "label", "root")


def sendable(tax: Taxonomy, derived: DataFrame) -> DataFrame:
    """A table derived from the taxonomy, marked for broadcast where its size is known to be small."""
    return F.broadcast(derived) if tax.local() is not None or small(derived) else derived


def small(df: DataFrame, rows: int = 1_000_000) -> bool:
    """Whether a table of a few narrow columns has at most so many rows, and so may be broadcast."""
    return df.limit(rows + 1).count() <= rows
