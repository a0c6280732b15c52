"""Sources, stores, streaming and the SQL surface."""

import numpy as np
from pyspark.sql import functions as F

from tallspan.functions.register import register
from tallspan.functions.rng import gaussian_block, uniform
from tallspan.matrix import MatrixHandle
from tallspan.operators.layout import balance_by_nnz, balance_report, moved_share, read_column_chunk, skew_of, store_column_chunks
from tallspan.plans import workloads
from tallspan.sources import tables
from tallspan.streaming import gram


def test_coordinate_text(spark, tmp_path):
    (tmp_path / "m.mtx").write_text("%%MatrixMarket\n% note\n3 4 3\n1 1 2.5\n3 4 1\n3 4 2\n")
    a = tables.read_coordinate_text(spark, str(tmp_path / "m.mtx"))
    assert a.n == 4 and sorted(map(tuple, a.coords.collect())) == [(0, 0, 2.5), (2, 3, 3.0)]
    from tallspan.sources.datasource import register as source

    source(spark)
    assert spark.read.format("coordmatrix").load(str(tmp_path / "m.mtx")).count() == 3


def test_stores(spark, sf, tmp_path):
    a = workloads.part_supplier(spark, sf)
    tables.store_blocks(a, str(tmp_path / "blocks"))
    b = tables.read_blocks(spark, str(tmp_path / "blocks"))
    assert b.stats() == a.stats() and b.coords.agg(F.sum("value")).first()[0] == a.coords.agg(F.sum("value")).first()[0]
    store_column_chunks(a, str(tmp_path / "chunks"), 4)
    one = read_column_chunk(spark, str(tmp_path / "chunks"), 1, 4)
    assert {r.col_id for r in one.select("col_id").distinct().collect()} == {4, 5, 6, 7}
    block = gaussian_block(5, 2)
    tables.checkpoint_block(spark, block, str(tmp_path / "b"), 3)
    assert np.array_equal(tables.resume_block(spark, str(tmp_path / "b"), 3), block)


def test_balance(spark, sf):
    a = workloads.document_bigram(spark, sf)
    got = balance_report(a.rows(), 4).collect()
    most = a.stats().max_row_nnz
    assert max(r.nnz for r in got) <= a.stats().nnz / 4 + most and sum(r.rows for r in got) == a.stats().m
    assert 0 <= moved_share(a, 4) < 0.5
    b = balance_by_nnz(a, 4, limit=0.0)
    assert b.rows().count() == a.stats().m and skew_of(b.rows()) < 1.5


def test_moved_share_is_of_contiguous_ranges(spark, sf, monkeypatch):
    a = workloads.document_bigram(spark, sf)
    rows = sorted((r.row_id, len(r.idx)) for r in a.rows().collect())
    m, total, seen, moved = len(rows), sum(n for _, n in rows), 0, 0
    for k, (_, n) in enumerate(rows):
        moved += n * (k * 4 // m != seen * 4 // total)
        seen += n
    assert moved_share(a, 4) == moved / total
    # a matrix of many equal rows: both splits are the same, however many rows there are
    even = MatrixHandle(spark.range(1_000_008).select(F.col("id").alias("row_id"), F.lit(0).cast("long").alias("col_id"), F.lit(1.0).alias("value")), None, 1)
    assert moved_share(even, 4) == 0


def test_stream_equals_batch(spark, sf, tmp_path):
    events = tables.load_table(spark, sf, "events")
    # a late marker row closes all windows
    last = events.orderBy(F.desc("ts")).limit(1).withColumn("ts", F.expr("ts + interval 20 days")).withColumn("event_id", F.lit(-1).cast("long"))
    events.withColumn("day", F.to_date("ts")).repartition(1, "day").write.partitionBy("day").parquet(str(tmp_path / "days"))
    src = tmp_path / "src"
    for k, d in enumerate(sorted(r.d for r in events.select(F.to_date("ts").alias("d")).distinct().collect())):
        events.where(F.to_date("ts") == d).coalesce(1).write.mode("append").parquet(str(src))
    last.coalesce(1).write.mode("append").parquet(str(src))
    q = gram.start_gram(gram.read_events(spark, str(src), 8), str(tmp_path / "out"), str(tmp_path / "ck"))
    q.awaitTermination(120)
    assert q.exception() is None
    got = sorted(map(tuple, gram.gram_so_far(spark, str(tmp_path / "out")).collect()))
    assert got == sorted(map(tuple, gram.batch_gram(events).collect()))


def test_sql_surface(spark):
    register(spark)
    assert spark.sql("SELECT stable_round(1.23456789D, 3)").first()[0] == 1.235
    assert spark.sql("SELECT uniform48(42, 1, 2, 'a')").first()[0] == uniform(42, 1, 2, "a")
    assert spark.sql("SELECT count(*) FROM sketch_block(4, 2, 42)").first()[0] == 8
    g = spark.sql("SELECT gram_agg(v) FROM VALUES (array(1D, 2D)), (array(0D, 1D)) AS t(v)").first()[0]
    assert g == [1.0, 2.0, 2.0, 5.0]


def event_files(spark, path, rows):
    """One file an event batch, in order: (event_id, minutes since 2024, user, type, value) each."""
    import time
    from datetime import datetime, timedelta

    start = datetime(2024, 1, 1)
    for batch in rows:
        data = [(i, start + timedelta(minutes=m), u, t, v, "{}") for i, m, u, t, v in batch]
        spark.createDataFrame(data, gram.EVENTS).coalesce(1).write.mode("append").parquet(str(path))
        time.sleep(1.1)  # files are taken by their time of writing, in whole seconds
    return str(path)


DAY = 24 * 60
BATCHES = [
    [(1, 0, 1, "click", 1.0), (2, 30, 1, "view", 2.5), (3, 60, 2, "view", 4.0)],
    [(4, 90, 1, "click", 3.0), (5, 2 * DAY, 2, "error", 1.0)],
    [(6, 9 * DAY, 3, "view", 1.0)],
    [(7, 10, 1, "click", 7.0), (8, 20 * DAY, 3, "view", 2.0)],
]


def test_stream_sketch_is_the_sum_of_batches(spark, tmp_path):
    src = event_files(spark, tmp_path / "src", BATCHES)
    block = gaussian_block(len(gram.EVENT_TYPES), 2)
    q = gram.start_sketch(gram.read_events(spark, src, 1), block, str(tmp_path / "out"), str(tmp_path / "ck"))
    q.awaitTermination(120)
    assert q.exception() is None
    assert gram.late_rows(q) == 1  # event 7
    closed = spark.read.parquet(src).where("event_id not in (7, 8)")
    g = np.zeros((5, 5))
    for r in gram.batch_gram(closed).collect():
        g[r.col_a, r.col_b] = g[r.col_b, r.col_a] = r.g
    got = {r.col_id: (r.f0, r.f1) for r in gram.sketch_so_far(spark, str(tmp_path / "out")).collect()}
    for j, row in enumerate(g @ block):
        assert np.allclose(got.get(j, (0.0, 0.0)), row)


def test_margins_in_both_modes_and_sliding_windows(spark, tmp_path):
    src = event_files(spark, tmp_path / "src", BATCHES[:3])
    finished = spark.read.parquet(src).withColumn("ts", F.col("ts").cast("timestamp")).withColumn("cents", F.round(F.col("value") * 100))
    want = sorted(map(tuple, gram.margins(finished).collect()))
    for mode in ("update", "complete"):
        stream = spark.readStream.schema(gram.EVENTS).option("maxFilesPerTrigger", 1).parquet(src).withColumn("cents", F.round(F.col("value") * 100))
        q = gram.start_margins(stream, str(tmp_path / mode), str(tmp_path / f"ck_{mode}"), mode)
        q.awaitTermination(120)
        assert q.exception() is None
        assert sorted(map(tuple, gram.margins_so_far(spark, str(tmp_path / mode)).collect())) == want
    assert gram.sliding(finished).agg(F.sum("events")).first()[0] == 4 * finished.count()  # a day of six-hour steps: four windows each


def test_running_rows_close_after_idleness(spark, tmp_path):
    src = event_files(spark, tmp_path / "src", BATCHES)
    rows = gram.running_rows(gram.read_events(spark, src, 1), "2 days")
    q = rows.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "ck")).outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert q.exception() is None
    got = sorted((r.user_id, r.events, dict(zip(gram.EVENT_TYPES, r.totals))) for r in spark.read.parquet(str(tmp_path / "out")).collect())
    none = dict.fromkeys(gram.EVENT_TYPES, 0.0)
    assert got[0] == (1, 3, none | {"click": 400.0, "view": 250.0})
    assert (2, 2, none | {"view": 400.0, "error": 100.0}) in got


def test_scored_rows(spark, sf):
    typed = tables.load_table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp")).withColumn("cents", F.round(F.col("value") * 100))
    rows = gram.day_rows(typed)
    g = np.zeros((5, 5))
    for r in gram.gram_frame(gram.row_coordinates(rows)).collect():
        g[r.col_a, r.col_b] = g[r.col_b, r.col_a] = r.g
    values, v = np.linalg.eigh(g)
    scored = gram.scored_rows(rows, v[:, -2:], np.sqrt(values[-2:]))
    assert abs(scored.agg(F.sum("leverage")).first()[0] - 2) < 1e-8


def test_buckets_join_without_a_shuffle(spark, sf, tmp_path):
    from tallspan.operators.joins import store_buckets

    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        coords = workloads.part_supplier(spark, sf).coords
        for name in ("bucket_a", "bucket_b"):
            store_buckets(coords, name, "row_id", 4, str(tmp_path / name))
        joined = spark.table("bucket_a").join(spark.table("bucket_b").select("row_id", F.col("col_id").alias("other")), "row_id")
        assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString()
        assert joined.count() == coords.join(coords.select("row_id", F.col("col_id").alias("other")), "row_id").count()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)
        for name in ("bucket_a", "bucket_b"):
            spark.sql(f"DROP TABLE IF EXISTS {name}")


def test_subsets_and_previews(spark, sf):
    from tallspan.operators.reports import page, preview

    a = workloads.events_hour(spark, sf)
    some = a.only_rows(spark.createDataFrame([(1,), (2,), (2,), (-5,)], "row_id long"))
    assert {r.row_id for r in some.coords.select("row_id").distinct().collect()} <= {1, 2} and some.n == a.n
    band = a.only_columns("hour between 8 and 9")
    assert band.stats().m == a.stats().m and band.n == a.columns.where("hour between 8 and 9").count()
    names = {r.col_id: (r.event_type, r.hour) for r in band.columns.collect()}
    assert sorted(names) == list(range(band.n)) and [names[j] for j in sorted(names)] == sorted(names.values())
    assert band.coords.agg(F.sum("value")).first()[0] == a.coords.join(a.columns, "col_id").where("hour between 8 and 9").agg(F.sum("value")).first()[0]
    none = a.only_columns("hour > 99")
    assert none.n == 0 and none.coords.count() == 0
    few = preview(a.coords, 0.3)
    rows = {r.row_id for r in few.select("row_id").distinct().collect()}
    assert few.count() == a.coords.where(F.col("row_id").isin(*rows)).count() > 0
    ids = a.coords.select("row_id", "col_id")
    pages = [page(ids, ["row_id", "col_id"], k, 7).collect() for k in range(3)]
    assert [tuple(r) for p in pages for r in p] == sorted(map(tuple, ids.collect()))[:21]


def test_table_function_and_views(spark, sf):
    from tallspan.config import SvdOptions
    from tallspan.operators import leverage, svd

    register(spark)
    got = spark.sql("SELECT * FROM leverage_topk(TABLE(SELECT * FROM VALUES (0L, 0L, 9D), (1L, 1L, 4D), (2L, 2L, 1D) AS t(col_a, col_b, g)) WITH SINGLE PARTITION, 1, 2)").collect()
    assert [r.col_id for r in got] == [0, 1] and abs(got[0].leverage - 1) < 1e-12
    a = workloads.document_bigram(spark, sf)
    r = svd.randomized_svd(a, SvdOptions(3, 2, 2))
    leverage.register_views(r, "three_")
    assert spark.table("three_sigma").count() == 3
    assert abs(spark.sql("SELECT sum(leverage) FROM three_scores").first()[0] - 3) < 1e-8
    assert spark.sql("SELECT count(DISTINCT phase) FROM three_phases").first()[0] >= 3
    y, z = svd.low_rank_pair(r)
    assert y.count() == a.rows().count() and z.shape == (3, a.n)


def test_results_replace_themselves(spark, tmp_path):
    frame = spark.range(3).toDF("col_id")
    for _ in range(2):
        tables.save_result({"scores": frame}, str(tmp_path / "results"), "a")
    tables.save_result({"scores": frame}, str(tmp_path / "results"), "b")
    assert spark.read.parquet(str(tmp_path / "results" / "scores")).groupBy("run_id").count().count() == 2
    assert spark.read.parquet(str(tmp_path / "results" / "scores")).count() == 6
