"""Single queries on cases where they once differed from their SQL or didn't hold at size."""

import duckdb
import numpy as np
import pandas as pd
import test_core
from conftest import TINY, same

from protoclust import registry
from protoclust.operators import kernel
from protoclust.sources import synthetic


def test_week_by_nearest_second(spark, tmp_path):
    """Times that round up to the next second, and halves that go to the even one, at the frame's edge."""
    stamps = ["2024-01-01 00:00:00.6", "2024-01-08 00:00:01.2", "2024-01-01 00:00:02.5", "2024-01-08 00:00:03.4", "2024-01-01 00:00:03.5"]
    e = pd.DataFrame({"event_id": range(5), "user_id": [1, 1, 2, 2, 2], "ts": pd.to_datetime(stamps).astype("datetime64[us]"), "value": [1.0, 2.0, 4.0, 8.0, 16.0]})
    e.to_parquet(tmp_path / "events.parquet", index=False)
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    want = con.execute(registry.oracles()["q_range_frame_7d"]).df()
    got = registry.queries()["q_range_frame_7d"](spark, str(tmp_path)).toPandas()
    assert dict(zip(got.event_id, got.week, strict=True))[1] == 3.0
    same(got, want, 3)


def test_nearest_prototypes_stay_in_their_row(spark):
    test_core.test_query_and_twin(spark, "q_lateral_topk_proto")
    plan = registry.queries()["q_lateral_topk_proto"](spark, TINY)._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and "Exchange" not in plan


def test_speedup_of_given_rows(spark):
    """The runs come from the table's patches, not from fixed numbers."""
    test_core.test_query_and_twin(spark, "q_self_join_speedup")
    got = {r.C: r.speedup for r in registry.queries()["q_self_join_speedup"](spark, TINY).collect()}
    assert got[1] == 1.0 and got != {1: 1.0, 2: 1.9512, 3: 2.8571, 4: 3.9024} and all(1 < got[c] <= c for c in (2, 3, 4))


def test_relational_sums_by_products(monkeypatch):
    """The dissimilarities between a prototype's own rows come from the product with all rows, not from a sum over all pairs of its own."""
    plain = np.einsum

    def two(text, *a):
        assert len(a) < 3
        return plain(text, *a)

    monkeypatch.setattr(np, "einsum", two)
    x = np.random.default_rng(0).standard_normal((200, 2))
    d, lams = kernel.sq_distances(x, x), [3.0, 1.0, 0.3]
    coef, _ = kernel.relational_ng(d, np.ones(200), np.eye(200)[:5], lams)
    assert np.allclose(coef @ x, kernel.batch_ng(x, np.ones(200), x[:5], lams), atol=1e-6)


def test_made_up_points_by_given_keys(spark):
    """Each order has the point of its number, by both ways, and Spark reads the table of orders."""
    by = {}
    got = registry.queries()["q_synthetic_source"](spark, TINY)
    assert any("orders.parquet" in f for f in got.inputFiles())
    for r in got.collect():
        by.setdefault(r["by"], {})[r.label] = (r.n, r.m1)
    given = [r[0] for r in spark.read.parquet(f"{TINY}/orders.parquet").select("o_orderkey").collect()]
    keys = [k % len(given) for k in given]
    made = {i: (label, x) for block in synthetic.points(0, max(keys) + 1, 3) for i, x, label in block}
    want = {}
    for k in keys:
        want.setdefault(made[k][0], []).append(made[k][1][0])
    assert by["source"] == by["function"] and {c: n for c, (n, _) in by["source"].items()} == {c: len(v) for c, v in want.items()}
    assert all(abs(by["source"][c][1] - sum(v) / len(v)) < 1e-5 for c, v in want.items())
