"""A sample of the catalog against its DuckDB twins on the smallest tables; the driver compares all of them."""

import os

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from symbolic_ts import catalog

D = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{D}/{t}.parquet'")
    return c


def test_names_of_twins_are_queries():
    assert set(catalog.oracle_sql()) <= set(catalog.queries())


@pytest.mark.skipif(not os.path.isdir(D), reason="no tables here")
@pytest.mark.parametrize("name", ["q_znorm_user", "q_xslice_upsample", "q_sax_chars", "q_neighbours", "q_mean_rank", "q_asof_events", "q_errors_cube", "q_win_session", "q_udf_min_distance", "q_udaf_centroid", "q_udtf_windows", "q_sql_surface", "q_roundtrip_tsv"])
def test_twin(spark, con, name):
    df = catalog.queries()[name](spark, D)
    cols = sorted(df.columns)
    got = sorted(str([r[c] for c in cols]) for r in df.collect())
    rel = con.sql(catalog.oracle_sql()[name])
    at = [rel.columns.index(c) for c in cols]
    assert got == sorted(str([r[i] for i in at]) for r in rel.fetchall())


def test_functions_of_sql_text_take_null_and_empty_series(spark):
    from symbolic_ts.functions import surface

    surface.register(spark)
    df = spark.createDataFrame([(1, [1.0, 2.0, 3.0], "abca"), (2, [], ""), (3, None, None), (4, [5.0], "a")], "id long, v array<double>, t string")
    df.createOrReplaceTempView("odd_series")
    got = {r["id"]: (r["w"], r["d"]) for r in spark.sql("SELECT id, series_letters(v, 3, 4) AS w, least_distance(t, 'bd') AS d FROM odd_series").collect()}
    assert {k: len(w) for k, (w, _) in got.items()} == {1: 3, 2: 0, 3: 0, 4: 3}
    # "bc" is one step from "bd".
    assert {k: d for k, (_, d) in got.items()} == {1: 1, 2: None, 3: None, 4: None}
    rows = spark.sql("SELECT id, w.* FROM odd_series, LATERAL windows_of(v, 2) w").collect()
    assert sorted((r["id"], r["pos_first"], r["pos_last"], r["level"]) for r in rows) == [(1, 0, 1, 1.5), (1, 1, 2, 2.5), (4, 0, 0, 5.0)]
    rows = spark.sql("SELECT id, r.* FROM odd_series, LATERAL locate_runs(t, array('a', 'bc', 'a')) r").collect()
    assert sorted((r["id"], r["run"], r["pos"]) for r in rows) == [(1, "a", 0), (1, "a", 3), (1, "bc", 1), (4, "a", 0)]


ODD = [-3e-7, 3e-7, -0.0, 0.0, 0.5, -0.0000005, 0.0000005, 1.0000005, -2.5000005, 0.1234565, 1.005e-6, 1e300, -1e16, float("inf"), float("-inf"), 4503599627.370496]


def test_rounding_is_that_of_duckdb(spark):
    from symbolic_ts.functions.discretize import rounded

    rng = np.random.default_rng(3)
    values = ODD + [float(x) for x in rng.normal(0, 1, 2000)] + [float(k) / 2e6 for k in range(-999, 1000, 2)]
    got = spark.createDataFrame([(values,)], "v array<double>").select(catalog.r6(F.col("v")), rounded(F.lit(None).cast("double"), 6)).first()
    want = duckdb.execute("SELECT list_transform($1::DOUBLE[], lambda x: round(x, 6))", [values]).fetchone()[0]
    assert list(map(str, got[0])) == list(map(str, want)) and got[1] is None


def _twin(spark, tmp_path, name, **tables):
    """Whether a query gives the very rows of its twin, signs of zeros included, on tables made here."""
    con = duckdb.connect()
    for table, rows in tables.items():
        con.execute(f"COPY ({rows}) TO '{tmp_path}/{table}.parquet' (FORMAT parquet)")
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{tmp_path}/{table}.parquet'")
    df = catalog.queries()[name](spark, str(tmp_path))
    cols = sorted(df.columns)
    rel = con.sql(catalog.oracle_sql()[name])
    at = [rel.columns.index(c) for c in cols]
    return sorted(str([r[c] for c in cols]) for r in df.collect()), sorted(str([r[i] for i in at]) for r in rel.fetchall())


@pytest.mark.parametrize("name", ["q_roundtrip_tsv", "q_roundtrip_json", "q_roundtrip_orc", "q_roundtrip_parquet"])
def test_files_of_numbers_below_the_last_place_keep_their_sign(spark, tmp_path, name):
    got, want = _twin(spark, tmp_path, name, embeddings="SELECT i::BIGINT AS vec_id, [-0.0000003, 0.5 + i, 0.0000003]::FLOAT[] AS embedding, (i % 2)::INTEGER AS label FROM range(4) t(i)")
    assert got == want and "-0.0" in got[0]


def test_range_frame_counts_by_rounded_seconds(spark, tmp_path):
    times = ["00:00:00.4", "00:00:00.5", "00:00:01.5", "00:00:02.5", "00:00:02.6"]
    rows = " UNION ALL ".join(f"SELECT {10 * k + i}::BIGINT AS event_id, 1::BIGINT AS user_id, TIMESTAMP '2024-01-0{k + 1} {t}' AS ts" for k in range(2) for i, t in enumerate(times))
    got, want = _twin(spark, tmp_path, "q_range_frame", events=rows)
    assert got == want


@pytest.mark.parametrize("name", ["q_penalty", "q_symbol_distance"])
def test_twins_that_read_a_table(spark, con, name):
    df = catalog.queries()[name](spark, D)
    assert df.inputFiles()
    rel = con.sql(catalog.oracle_sql()[name])
    assert sorted(map(tuple, df.select(*rel.columns).collect())) == sorted(rel.fetchall())
