"""Queries against DuckDB on the smallest tables; the driver compares all of them at a larger size."""

from __future__ import annotations

import os

import duckdb
import pandas as pd
import pytest

from rankweave.plans import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["matrix_m1", "matrix_m5", "sequence_m1", "positions_m3_strict", "runs_m1", "support_pairs_m1", "support_ht_sum_m1", "support_ragged_m2", "mine_m1_ht", "mine_m4_ht", "generate_m4", "bound_ht_m4", "crisp_med_m1", "ttest_pairs_m1", "members_m1_t07", "odds_ratio_m1", "scale_cols", "op_asof_events", "op_session", "sql_udf_bounds", "udtf_hits"]


def _plain(frame: pd.DataFrame) -> pd.DataFrame:
    out = pd.DataFrame({c: frame[c].map(lambda v: "" if v is None or v != v else f"{v:.6g}" if isinstance(v, float) else str(v)) for c in sorted(frame.columns)})
    return out.sort_values(list(out.columns)).reset_index(drop=True)


@pytest.mark.parametrize("name", SOME)
def test_query(spark, sf_dir, name):
    con = duckdb.connect()
    for t in TABLES:
        path = f"{sf_dir}/{t}.parquet"
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path}{'/*.parquet' if os.path.isdir(path) else ''}'")
    got, want = _plain(registry.QUERIES[name](spark, sf_dir).toPandas()), _plain(con.execute(registry.ORACLES[name]).df())
    pd.testing.assert_frame_equal(got, want)


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def _against_duckdb(spark, d, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{d}/{t}.parquet'")
    got, want = _plain(registry.QUERIES[name](spark, d).toPandas()), _plain(con.execute(registry.ORACLES[name]).df())
    pd.testing.assert_frame_equal(got, want)
    return got


def test_significance_takes_the_whole_graph(spark):
    d = "/root/testdata/sf0.01"
    marked = {r[0] for r in registry.validation.interacting_rows(registry.edges(spark, d, "e2s")).collect()}
    got = _against_duckdb(spark, d, "fisher_m1")
    assert any(int(x) % 3 for x in marked) and set(got["size"]) == {"50"}
    members = registry.validation.sampled(registry.members_m1(spark, d, 0.5).select("pattern", "row_id"), 50).collect()
    want = {p: 0 for p in got["pattern"]}
    for r in members:
        want[r.pattern] += r.row_id in marked
    assert dict(zip(got["pattern"], got["marked"].astype(int), strict=True)) == want


def test_surveyed_workloads_are_registered(spark, monkeypatch):
    found = set(registry.QUERIES)
    assert {f"grid_{m}" for m in ("m1", "m2", "m3", "m5", "m7", "m8", "m9")} | {f"vary_dataset_{m}" for m in ("m2", "m3", "m7")} | set(registry.ENRICHED) <= found
    asked = []
    monkeypatch.setattr(registry.workloads, "grid", lambda matrices, shares, graphs, samples, max_len=None: asked.append((list(matrices), shares, list(graphs), samples, max_len)))
    registry.QUERIES["grid_m1"](spark, "/root/testdata/sf0.001")
    assert asked == [(["m1"], [0.05, 0.1, 0.2], ["e1s", "e2s", "e3s"], [50, 100], None)]


def test_dimensions_come_from_the_vectors(spark, tmp_path):
    spark.createDataFrame([(1, [0.5] * 20, 0), (2, [0.5] * 18, 1)], "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    got = {(int(r.u), int(r.v)) for r in registry.edges(spark, str(tmp_path), "e5").collect()}
    assert got == {(a, b) for a in range(1, 21) for b in range(a + 1, 21) if (b - a) % 8 == 0}
