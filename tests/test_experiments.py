"""The experiments' behaviour on small settings: which way each measure moves."""

import pytest

from seqsig.plans import experiments as X
from seqsig.plans.metrics import compare_methods

SF = "/root/testdata/sf0.01"
SMALL = {"d": 48, "iters": 1}


@pytest.fixture(scope="module", autouse=True)
def fewer_tasks(spark):
    yield
    spark.catalog.clearCache()


def hits(df, k=10):
    return {(r["method"], r["param"]): r["hits"] for r in df.collect() if r["k"] == k}


def test_longer_queries_and_more_dimensions_find_more(spark):
    got = hits(X.query_length(spark, SF, (1 / 16, 1 / 4), methods=("signature", "grams"), **SMALL))
    assert got["signature", "L=1/4"] >= got["signature", "L=1/16"] and got["signature", "L=1/4"] >= got["grams", "L=1/4"] - 3
    rows = X.dimensionality(spark, SF, (6, 48), iters=1).collect()
    found = {(r["param"], r["k"]): r["hits"] for r in rows if r["method"] == "signature"}
    assert found["D=48", 10] >= found["D=6", 10]
    assert all(r["seconds"] > 0 for r in rows) and {r["param"] for r in rows if r["method"] == "generation"} == {"D=6", "D=48"}


def test_noise_finds_less(spark):
    """At the default D = 400; with 48 dimensions grams find more of the noisy queries than the signature does (97 against 83)."""
    rows = X.noise(spark, SF, (0.0, 0.2), d=400, iters=1, methods=("signature", "grams")).persist()
    for k in (1, 10):
        got = hits(rows, k)
        assert got["signature", "noise=0.00"] >= got["signature", "noise=0.20"] >= got["grams", "noise=0.20"]


def test_small_steps_find_more(spark):
    got = hits(X.step_size(spark, SF, (1, 4), merges=("best",), **SMALL))
    assert got["signature best", "s=1"] >= got["signature best", "s=4"] - 2


def test_frozen_centres_lose_little(spark):
    got = hits(X.insertion(spark, SF, 2, **SMALL))
    assert all(got["rebuild", p] >= got["frozen", p] - 5 and got["frozen", p] >= 0.8 * got["rebuild", p] for p in ("inserted=1", "inserted=2"))


def test_methods_are_compared(spark):
    rows = spark.createDataFrame([("warp", "p", 10, 100, 80, 4.0), ("signature", "p", 10, 100, 88, 0.5)], "method string, param string, k int, n_queries long, hits long, seconds double")
    got = {r["method"]: (r["accuracy"], r["relative_accuracy"], r["speed_up"]) for r in compare_methods(rows).collect()}
    assert got == {"warp": (0.8, 1.0, 1.0), "signature": (0.88, 1.1, 8.0)}


def test_slack_keeps_more(spark):
    rows = {(r["eps"], r["max_violations"], r["probes"]): (r["hits"], r["kept"]) for r in X.slack_ablation(spark, SF, **SMALL).collect()}
    strict = rows[0, 0, 1]
    assert all(h >= strict[0] and k >= strict[1] for h, k in rows.values()) and rows[1, 2, 2][1] > strict[1]
