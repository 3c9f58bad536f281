"""One door to all mining methods."""

from __future__ import annotations

from pyspark.sql import DataFrame

from .measures import METHODS
from .model import GraphDb
from .operators.class_first import RunStats
from .taxonomy import Taxonomy


def mine(db: GraphDb, tax: Taxonomy, eps: float, method: str = "class_first", check: str | None = None, **options) -> tuple[DataFrame, RunStats]:
    """Frequent patterns of db over tax by the named method, and the run's statistics.

    check: 'fail', 'drop_vertex' or 'unknown_root' (a root of its own) treats vertices without a known label; None trusts the
    input.
    """
    if method not in METHODS:
        raise ValueError(f"method must be one of {', '.join(METHODS)}")
    if check == "unknown_root":
        tax, vertices = tax.with_unknown(db.vertices)
        db = GraphDb(vertices, db.edges, db.directed, db.n_graphs, db.name)
    elif check:
        vertices = tax.validate_over(db.vertices, check)
        edges = db.edges
        for end in ("src", "dst"):
            edges = edges.join(vertices.select("graph_id", vertices["vid"].alias(end)), ["graph_id", end], "left_semi")
        db = GraphDb(vertices, edges, db.directed, db.n_graphs, db.name)
    return METHODS[method](db, tax, eps, **options)
