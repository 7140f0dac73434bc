"""Denominators of the accuracy measures."""

from routeatlas.metrics import paths as M


def test_error_quantiles_count_unanswered_pairs(spark):
    df = spark.createDataFrame([("x", 1.0, 2.0), ("x", None, 5.0), ("y", 4.0, 4.0), ("y", 50.0, 5.0)], "technique string, est double, real double")
    got = {r["technique"]: r for r in M.error_quantiles(df, "est", "real", ("technique",), 20.0).collect()}
    assert (got["x"]["asked"], got["x"]["n"], got["x"]["below"]) == (2, 1, 1.0)
    assert (got["y"]["asked"], got["y"]["n"], got["y"]["below"]) == (2, 2, 0.5)


def test_error_quantiles_without_any_estimate(spark):
    df = spark.createDataFrame([("x", None, 2.0)], "technique string, est double, real double")
    (row,) = M.error_quantiles(df, "est", "real", ("technique",), 20.0).collect()
    assert row["asked"] == 1 and row["n"] == 0 and row["q50"] is None and row["below"] is None
