"""Queries against their DuckDB oracles on the smallest tables, and the shapes the experiments must show."""

import os

import duckdb
import pytest

from jsonshape.oracles import ORACLES
from jsonshape.queries import QUERIES

QUICK = [
    "kind_counts_W1", "node_count_W2", "distinct_types_W9b", "exact_entropy_W2", "key_merge_nodes_W7", "key_entropy_W4", "collections_W5", "feature_vectors_W2",
    "bicluster_seeds_W9b", "cover_merge_W2", "recall_key_merge_W5_1", "schema_entropy_W3", "validate_examples", "reject_counts", "drift_daily", "stream_key_merge",
    "types_by_shredder", "rel_top_k", "rel_cube", "rel_containment_join", "rel_interval_join", "jaccard_example", "record_need", "cover_example",
]


def norm(row):
    return tuple(round(x, 6) if isinstance(x, float) else x for x in row)


@pytest.mark.parametrize("name", QUICK)
def test_oracle(spark, sf, name):
    c = duckdb.connect()
    for f in os.listdir(sf):
        c.sql(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{sf}/{f}'")
    df = QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted((norm(r) for r in df.select(*cols).collect()), key=str)
    want = sorted((norm(r) for r in c.sql(f"SELECT {', '.join(cols)} FROM ({ORACLES[name]})").fetchall()), key=str)
    assert got == want


def test_merged_tables_have_six_entities(spark, sf):
    rows = {(r.truth, r.n_entities) for r in QUERIES["cover_merge_W8"](spark, sf).collect()}
    assert len(rows) == 6 and all(r.n == r.n_admitted for r in QUERIES["cover_merge_W8"](spark, sf).collect())


def test_cover_merge_beats_kmeans_and_key_merge(spark, sf):
    rows = QUERIES["sym_diff_W8"](spark, sf).collect()
    total = lambda a: sum(r["diff"] for r in rows if r.algorithm == a)
    assert total("cover_merge") == 0 < total("kmeans") and total("cover_merge") < total("key_merge")


def test_merge_makes_fewer_entities(spark, sf):
    rows = {r.algorithm: r.entities for r in QUERIES["entity_count_W9"](spark, sf).collect()}
    assert rows["cover_merge"] < rows["bicluster"] < rows["exact_types"]


def test_iteration_reaches_full_recall(spark, sf):
    rows = QUERIES["iterative_W9b"](spark, sf).orderBy("round").collect()
    assert rows[-1].failures == 0 and all(a.sample_records <= b.sample_records for a, b in zip(rows, rows[1:], strict=False))


def test_native_validation_agrees(spark):
    from jsonshape.operators import validate
    from jsonshape.plans import discover, workloads

    df = workloads.nulls_and_mixed(spark)
    s = discover.discover(df).schema
    a = {r.id: r.admitted for r in validate.check(df, s).collect()}
    b = {r.id: r.admitted for r in validate.check_native(df, s).collect()}
    assert a == b and all(a.values())


def test_empty_input(spark):
    from jsonshape.plans import discover

    df = spark.createDataFrame([], "id long, json string")
    assert discover.discover(df).schema.__class__.__name__ == "Never"


def test_sql_functions_and_source(spark):
    from jsonshape.functions import sql
    from jsonshape.plans import discover, workloads
    from jsonshape.sources import datasource

    s = discover.discover(workloads.login_serve(spark)).schema
    sql.register(spark, {"demo": s})
    datasource.register(spark)
    spark.read.format("json_workload").option("name", "W2f").load().createOrReplaceTempView("demo")
    assert [r.k for r in spark.sql("SELECT json_kind(json) k FROM demo").collect()] == ["O", "O"]
    assert all(r.ok for r in spark.sql("SELECT admits_demo(json) ok FROM demo").collect())
    assert round(spark.sql("SELECT key_space_entropy(json) e FROM demo").first().e, 4) == 0.6931
    assert spark.sql("SELECT count(*) n FROM demo, LATERAL shred_json(json)").first().n == 14
    assert spark.sql("SELECT entities FROM discover_json_schema(TABLE(SELECT json FROM demo) WITH SINGLE PARTITION)").first().entities == 2


def test_late_rows_and_windows(spark):
    from pyspark.sql import functions as F

    from jsonshape.plans import discover, workloads
    from jsonshape.streaming import stream

    s = discover.discover(workloads.login_serve(spark)).schema
    df = spark.createDataFrame([(0, workloads.LOGIN_SERVE[0], "2024-01-01 00:00:00"), (1, workloads.INVALID[0], "2024-01-01 01:00:00"), (2, "{", "2024-01-02 00:00:00")], "id long, json string, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
    rows = {str(r.start)[:10]: (r.n, r.rejected) for r in stream.watch(df, s).collect()}
    assert rows == {"2024-01-01": (2, 1), "2024-01-02": (1, 1)}


def test_entity_scopes(spark, sf):
    rows = {(r.option, r.scope): r.entities for r in QUERIES["entity_scopes"](spark, sf).collect()}
    assert rows["collections", "$"] == rows["root", "$"] == 5 and rows["every_tuple", "$.payload"] == 5
    assert ("root", "$.payload.items[*]") not in rows and rows["collections", "$.payload.items[*]"] == 1


def twice_the_lines(sf, to):
    """A copy of the tables whose lineitem holds each row twice, so that ids made of its columns collide."""
    import shutil

    for f in os.listdir(sf):
        shutil.copy(f"{sf}/{f}", to)
    duckdb.sql(f"COPY (SELECT * FROM '{sf}/lineitem.parquet' UNION ALL SELECT * FROM '{sf}/lineitem.parquet') TO '{to}/lineitem.parquet' (FORMAT parquet)")
    return str(to)


@pytest.mark.parametrize("name", ["cover_merge_W8", "single_W8"])
def test_records_that_share_an_id_count_once_each(spark, sf, tmp_path, name):
    d = twice_the_lines(sf, tmp_path)
    n = {t: duckdb.sql(f"SELECT count(*) FROM '{d}/{t}.parquet'").fetchall()[0][0] for t in ("lineitem", "orders", "nation")}
    got = {r.truth: (r.n_entities, r.n_truths, r.n, r.n_admitted) for r in QUERIES[name](spark, d).collect()}
    truths = 1 if name == "cover_merge_W8" else 6
    assert all(got[t] == (1, truths, k, k) for t, k in n.items())


def test_edits_of_more_types_than_a_driver_should_hold(spark, sf, monkeypatch):
    from pyspark.sql import functions as F

    from jsonshape.plans import experiments

    rows = spark.range(20_600).select("id", F.concat(F.lit('{"k'), "id", F.lit('":1}')).alias("json"), F.lit(None).cast("string").alias("truth"))
    monkeypatch.setitem(experiments.WORKLOADS, "many", lambda s, d: rows)
    got = {r.algorithm: (r.failing_types, r.edits) for r in experiments.edits_needed(spark, sf, ("many",)).collect()}
    assert got["cover_merge"] == (0, 0)
    assert got["key_merge"][0] > 20_000 and got["key_merge"][0] == got["key_merge"][1]  # each is one more optional key
