"""XML round trip, streams against their batch twins, SQL functions."""

from pyspark.sql import functions as F

from strata_time import algebra
from strata_time.functions import registered
from strata_time.functions.periods import B, E
from strata_time.sources import publish, sinks, xml
from strata_time.streaming import periods


def same(a, b):
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_markers_round_trip(spark, sf):
    cat = publish.open_catalog(spark, sf)
    tiers, incidents = publish.crm_tier(cat).persist(), publish.crm_incident(cat).persist()
    back_t, back_i = xml.from_markers(xml.to_markers(publish.crm_customer(cat), tiers, incidents))
    assert same(back_t, tiers) and same(back_i, incidents)


def test_xml_files(spark, tmp_path):
    rows = spark.createDataFrame([(1, "a"), (2, "b<c")], "k long, v string")
    xml.write_xml(rows, f"{tmp_path}/x", "item")
    assert same(xml.read_xml(spark, f"{tmp_path}/x", "item", "k long, v string"), rows)


def test_stream_of_instants_gives_closed_periods(spark, sf, tmp_path):
    source = str(tmp_path / "in")
    spark.read.parquet(f"{sf}/events.parquet").repartitionByRange(2, "ts").write.parquet(source)
    stream = periods.stream_open_close(periods.stream_events(spark, source, 10), "1 second")
    q = stream.writeStream.format("memory").queryName("closed").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    got = spark.table("closed").select("user_id", "event_type", F.col(B).cast("timestamp_ntz").alias(B), F.col(E).cast("timestamp_ntz").alias(E))
    want = periods.batch_open_close(spark.read.parquet(f"{sf}/events.parquet"))
    assert got.exceptAll(want).isEmpty() and got.count() > 0.5 * want.count()


def test_late_instants_split_periods(spark):
    t = lambda d: f"timestamp_ntz'2024-01-{d:02d}'"
    emitted = spark.sql(f"SELECT 1L user_id, 'view' event_type, {t(1)} {B}, {t(9)} {E}")
    late = spark.sql(f"SELECT 1L user_id, 'click' event_type, {t(4)} ts")
    got = sorted((r.sign, r.event_type, r[B].day, r[E].day) for r in periods.repaired(emitted, late).collect())
    assert got == [(-1, "view", 1, 9), (1, "click", 4, 9), (1, "view", 1, 4)]


def test_sql_functions(spark):
    registered.register(spark)
    a = "timestamp_ntz'2000-01-01', timestamp_ntz'2000-01-05', timestamp_ntz'2000-01-03', timestamp_ntz'2000-01-09'"
    r = spark.sql(f"SELECT sqlfn_overlaps({a}) o, sqlfn_intersect({a}) i").first()
    assert r.o and r.i[B].day == 3 and r.i[E].day == 5
    spark.sql("SELECT 1L tree_key, timestamp_ntz'2000-01-01' t UNION ALL SELECT 1L, timestamp_ntz'2000-01-03' UNION ALL SELECT 1L, timestamp_ntz'2000-01-03' UNION ALL SELECT 1L, timestamp_ntz'2000-01-07'").createOrReplaceTempView("points_of_a_tree")
    got = spark.sql("SELECT * FROM udtf_constant_periods(TABLE(points_of_a_tree) PARTITION BY tree_key ORDER BY t)").collect()
    assert sorted((x[B].day, x[E].day) for x in got) == [(1, 3), (3, 7)]


def test_covered_days(spark, sf):
    cat = publish.open_catalog(spark, sf)
    tier = publish.crm_tier(cat).where("tier = 'gold'")
    got = {r[0]: r[1] for r in tier.groupBy("c_custkey").agg(registered.udaf_covered_days()(B, E)).collect()}
    want = {r.c_custkey: r.days for r in algebra.queries()["total_valid_time"](spark, sf).where("tier = 'gold'").collect()}
    assert got == want


def test_bucketed_table(spark, sf):
    cat = publish.open_catalog(spark, sf)
    sinks.write_nodes(cat.document("ship").nodes(), "ship_nodes_test")
    try:
        assert spark.table("ship_nodes_test").count() == cat.document("ship").nodes().count()
    finally:
        spark.sql("DROP TABLE ship_nodes_test")
