from pathlib import Path

from graphlattice.plans.catalogue import QUERIES

SF = Path("/root/testdata/sf0.001")


def test_growth_shapes_follow_the_given_events(spark, tmp_path):
    got = {r["series"]: r["shape"] for r in QUERIES["growth_shapes"](spark, str(SF)).collect()}
    kinds = ("click", "error", "purchase", "signup", "view")
    assert got == {f"arrivals {k}": "linear" for k in kinds} | {f"values {k}": "exponential" for k in kinds}
    spark.read.parquet(str(SF / "events.parquet")).where("event_type = 'view'").write.parquet(str(tmp_path / "events.parquet"))
    assert {r["series"] for r in QUERIES["growth_shapes"](spark, str(tmp_path)).collect()} == {"arrivals view", "values view"}
