"""Measures against SQL, and the pieces under them: buckets of time, seams, sequences, types, choice."""

import random
from datetime import datetime, timedelta

import pytest
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType, StringType, StructField, StructType

from strata_time import measures, workloads
from strata_time.functions.periods import B, E
from strata_time.model.types import analog_type
from strata_time.operators.coalesce import coalesce_sequences, coalesce_timeline
from strata_time.operators.points import minute_of, periods_between, prefix_sums, settled
from strata_time.plans.stratum import chosen_method, dispatch, run_sequenced
from strata_time.sources import publish
from strata_time.workloads import EVENT_WINDOW, tree_of

FAST = ("k3_sliced_volume", "k1_per_tree", "open_incidents__x2", "ordered_turns__document", "q4_order", "incident_sequences", "adv_apex__auto", "computed_doc_names__s5", "prune_a_b_c")


@pytest.mark.parametrize("name", FAST)
def test_query_agrees_with_sql(spark, sf, duck, name):
    got = measures.queries()[name](spark, sf)
    cur = duck.execute(measures.oracle_sql()[name])
    columns = [c[0] for c in cur.description]
    assert sorted(columns) == sorted(got.columns)
    want = sorted(map(repr, cur.fetchall()))
    assert sorted(repr(tuple(r)) for r in got.select(*columns).collect()) == want


def line(spark, n, seed, step):
    """Disjoint rows with gaps and equal neighbours; values of two kinds and null."""
    rng, at, rows = random.Random(seed), datetime(1969, 12, 31, 23, 59), []
    for _ in range(n):
        begin = at + timedelta(microseconds=rng.choice((0, 0, 0, step)))
        at = begin + timedelta(microseconds=rng.randrange(1, step))
        rows.append((begin, at, rng.choice((1, 1, 2, None))))
    return rows, spark.createDataFrame(rows, f"{B} timestamp_ntz, {E} timestamp_ntz, val int")


@pytest.mark.parametrize("step", [40_000_000, 20_000_000_000, 3_000_000_000_000])
def test_time_line_seams(spark, step):
    rows, df = line(spark, 400, step, step)
    want = []
    for b, e, v in rows:
        if want and want[-1][1] == b and want[-1][2] == v:
            want[-1] = (want[-1][0], e, v)
        else:
            want.append((b, e, v))
    assert sorted(map(tuple, coalesce_timeline(df, "val").select(B, E, "val").collect()), key=lambda r: r[0]) == want


@pytest.mark.parametrize("step", [40_000_000, 20_000_000_000, 3_000_000_000_000])
def test_points_are_numbered_along_the_line(spark, step):
    rows, df = line(spark, 300, step + 1, step)
    points = sorted({t for r in rows for t in r[:2]})
    got = periods_between(df.select(F.explode(F.array(B, E)).alias("t")).distinct()).orderBy("cp_id").collect()
    assert [tuple(r) for r in got] == [(i, points[i], points[i + 1]) for i in range(len(points) - 1)]
    sums = prefix_sums(spark.createDataFrame([(t, 1) for t in points], "t timestamp_ntz, n long"), ["n"]).orderBy(B).collect()
    assert [r["n"] for r in sums] == list(range(1, len(points)))


def test_points_of_one_month_fall_into_many_buckets(spark, sf):
    state = publish.state_ver(publish.open_catalog(spark, sf))
    assert state.select(minute_of(B).alias("m")).distinct().count() > 100


def test_minutes_do_not_depend_on_the_zone(spark):
    odd = "timestamp_ntz'2024-03-31 02:30:00', timestamp_ntz'2024-03-31 03:30:00', timestamp_ntz'1969-12-31 23:59:59'"
    zone = spark.conf.get("spark.sql.session.timeZone")
    spark.conf.set("spark.sql.session.timeZone", "Europe/Berlin")
    try:
        got = [r[0] for r in spark.sql(f"SELECT explode(array({odd})) t").select(minute_of("t")).collect()]
    finally:
        spark.conf.set("spark.sql.session.timeZone", zone)
    assert got[1] - got[0] == 60 and got[2] == -1


def test_whole_sequences(spark):
    at = [datetime(2000, 1, d) for d in range(1, 6)]
    rows = [(at[0], at[1], 1), (at[0], at[1], 2), (at[1], at[2], 2), (at[1], at[2], 1), (at[2], at[3], 1), (at[3], at[4], 1)]
    df = spark.createDataFrame(rows, f"{B} timestamp_ntz, {E} timestamp_ntz, x int")
    want = [(at[0], at[2], [1, 2]), (at[2], at[4], [1])]
    for keys in ([], ["k"]):
        got = coalesce_sequences(df.withColumn("k", F.lit(1)), keys, ["x"], "x").orderBy(B)
        assert [tuple(r) for r in got.select(B, E, "items").collect()] == want


def test_type_analogs():
    plain = StructType([StructField("name", StringType()), StructField("parts", ArrayType(StructType([StructField("n", LongType())])))])
    out = analog_type(plain)
    assert out.names == ["name", "parts", B, E] and out["parts"].dataType.elementType.names == ["n", B, E]
    assert analog_type(out) == out and analog_type(StringType()) == StringType()


def test_choice(spark, sf):
    cat = publish.open_catalog(spark, sf)
    assert chosen_method(tree_of("adv_apex"), cat)[0] == "selected"
    assert chosen_method(tree_of("adv_second_child_ancestor"), cat, EVENT_WINDOW)[0] == "inplace"
    text = 'validtime [2024-01-10, 2024-01-11] document("siblings")//user/event[2]'
    got = dispatch(text, cat, method="auto").select("i_node", B, E)
    want = run_sequenced(tree_of("adv_second_child"), cat, EVENT_WINDOW, "selected").select("i_node", B, E)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_a_cluster_without_a_shared_folder_is_refused():
    class Context:
        master = "spark://host:7077"

        def getCheckpointDir(self):
            return None

    class Session:
        sparkContext = Context()
        conf = {}

    class Rows:
        sparkSession = Session()

    with pytest.raises(RuntimeError):
        settled(Rows())


@pytest.mark.parametrize("name", ["cp_worked", "cp_incident_not_action"])
def test_worked_periods_come_from_the_given_tables(spark, sf, duck, name):
    got = sorted(map(tuple, workloads.queries()[name](spark, sf).select("*").collect()))
    assert got == sorted(duck.sql(workloads.oracle_sql()[name]).fetchall()) and len(got) > 5
    if name == "cp_incident_not_action":
        methods = [r[0] for r in got]
        assert methods.count("maximal") > methods.count("selected") > 0
