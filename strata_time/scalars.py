"""Windows, rankings, conventional set operations and scalar functions over the published views."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from strata_time.algebra import _GROUPS, _sweep_sql, query
from strata_time.functions.periods import B, E, contains_instant, timeslice
from strata_time.model.period import instant
from strata_time.operators import aggregates as agg
from strata_time.operators import joins
from strata_time.sources import publish
from strata_time.workloads import ACTION, EVENTS, INCIDENT, NOW, TIER

AT = f"TIMESTAMP '{NOW}'"
LATER = "1999-01-01"

# -- windows and rankings within constant periods ----------------------------------------------

_CUT = f"""WITH {EVENTS}, p AS (SELECT user_id, vt_begin t FROM ver UNION SELECT user_id, vt_end FROM ver),
  c AS (SELECT user_id, t, lead(t) OVER (PARTITION BY user_id ORDER BY t) e FROM p),
  x AS (SELECT user_id, t vt_begin, e vt_end, event_type, value FROM ver JOIN c USING (user_id) WHERE e IS NOT NULL AND vt_begin <= t AND vt_end >= e)"""


def _pieces(cat) -> DataFrame:
    rows = agg.pieces(publish.siblings_ver(cat).select("user_id", "event_type", "value", B, E), ["user_id"])
    return rows.select("user_id", F.col("p_b").alias(B), F.col("p_e").alias(E), "event_type", "value")


@query(_CUT + " SELECT *, rank() OVER w::INT AS rk, dense_rank() OVER w::INT AS dense, round(percent_rank() OVER w, 6) AS pct, ntile(2) OVER (PARTITION BY user_id, vt_begin ORDER BY value DESC, event_type)::INT AS half FROM x WINDOW w AS (PARTITION BY user_id, vt_begin ORDER BY value DESC)")
def win_rank_per_period(cat):
    w = Window.partitionBy("user_id", B).orderBy(F.desc("value"))
    half = F.ntile(2).over(Window.partitionBy("user_id", B).orderBy(F.desc("value"), "event_type"))
    return _pieces(cat).select("*", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dense"), F.round(F.percent_rank().over(w), 6).alias("pct"), half.alias("half"))


@query(_CUT + " SELECT user_id, vt_begin, vt_end, event_type, value FROM (SELECT *, row_number() OVER (PARTITION BY user_id, vt_begin ORDER BY value DESC, event_type) k FROM x) WHERE k <= 2")
def topk_per_period(cat):
    k = F.row_number().over(Window.partitionBy("user_id", B).orderBy(F.desc("value"), "event_type"))
    return _pieces(cat).withColumn("k", k).where("k <= 2").drop("k")


@query(f"WITH {INCIDENT} SELECT o_orderkey, round(avg(date_diff('day', vt_begin, vt_end)) OVER (PARTITION BY c_custkey ORDER BY vt_begin RANGE BETWEEN INTERVAL 90 DAY PRECEDING AND CURRENT ROW), 6) AS trailing FROM incident")
def win_moving_avg(cat):
    day = F.expr(f"timestampdiff(DAY, timestamp_ntz'1970-01-01', {B})")
    w = Window.partitionBy("c_custkey").orderBy("day").rangeBetween(-90, 0)
    return publish.crm_incident(cat).withColumn("day", day).select("o_orderkey", F.round(F.avg(F.expr(f"timestampdiff(DAY, {B}, {E})")).over(w), 6).alias("trailing"))


@query(f"WITH {TIER} SELECT c_custkey, vt_begin, first_value(tier) OVER w AS first_tier, last_value(tier) OVER w AS last_tier, nth_value(tier, 2) OVER w AS second_tier FROM tier WINDOW w AS (PARTITION BY c_custkey ORDER BY vt_begin ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last(cat):
    w = Window.partitionBy("c_custkey").orderBy(B).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return publish.crm_tier(cat).select("c_custkey", B, F.first("tier").over(w).alias("first_tier"), F.last("tier").over(w).alias("last_tier"), F.nth_value("tier", 2).over(w).alias("second_tier"))


@query(f"WITH {ACTION} SELECT o_orderkey, action_no::INT AS action_no, row_number() OVER (PARTITION BY c_custkey ORDER BY vt_begin, o_orderkey, action_no)::INT AS pos FROM action")
def sort_period_stable(cat):
    """Order by begin with ties settled by document order; the place is a column, as no sort is stable."""
    w = Window.partitionBy("c_custkey").orderBy(B, "o_orderkey", "action_no")
    return publish.crm_action(cat).select("o_orderkey", "action_no", F.row_number().over(w).alias("pos"))


@query(f"WITH {ACTION} SELECT o_orderkey, string_agg(l_partkey::VARCHAR, ',' ORDER BY action_no) AS parts FROM action GROUP BY 1")
def sort_within_tree(cat):
    """Document order inside a tree: one exchange by tree, then a sort of each partition."""
    ordered = publish.crm_action(cat).repartition("o_orderkey").sortWithinPartitions("o_orderkey", "action_no")
    return ordered.groupBy("o_orderkey").agg(F.array_sort(F.collect_list(F.struct("action_no", "l_partkey"))).alias("x")).select("o_orderkey", F.array_join(F.transform("x", lambda a: a["l_partkey"].cast("string")), ",").alias("parts"))


# -- aggregates --------------------------------------------------------------------------------


@query(f"WITH {TIER}, {_sweep_sql('tier', 'tier')} SELECT * FROM swept WHERE n >= 3")
def seq_agg_having(cat):
    return agg.sweep_aggregate(publish.crm_tier(cat), ["tier"]).where("n >= 3")


def _cube_sql(sets: list[tuple[str, str]]) -> str:
    parts = " UNION ALL ".join(f"SELECT {i} set_no, {n} c_nationkey, {t} tier, vt_begin, vt_end FROM j" for i, (n, t) in enumerate(sets))
    return (
        f"WITH {TIER}, {_GROUPS}, d AS ({parts}), e AS (SELECT set_no, c_nationkey, tier, t, sum(x) x FROM (SELECT set_no, c_nationkey, tier, vt_begin t, 1 x FROM d UNION ALL SELECT set_no, c_nationkey, tier, vt_end, -1 FROM d) GROUP BY ALL) "
        "SELECT * FROM (SELECT set_no, c_nationkey, tier, t vt_begin, lead(t) OVER w vt_end, (sum(x) OVER w)::BIGINT n FROM e WINDOW w AS (PARTITION BY set_no, c_nationkey, tier ORDER BY t)) WHERE vt_end IS NOT NULL AND n > 0"
    )


def _grouped(cat, sets: list[list[str]]) -> DataFrame:
    rows = publish.crm_tier(cat).join(publish.crm_customer(cat).select("c_custkey", "c_nationkey"), "c_custkey").withColumn("one", F.lit(1))
    return agg.grouping_sweep(rows, sets, "one").drop("s")


@query(_cube_sql([("c_nationkey", "tier"), ("c_nationkey", "NULL"), ("NULL", "tier"), ("NULL", "NULL")]))
def seq_cube(cat):
    return _grouped(cat, [["c_nationkey", "tier"], ["c_nationkey"], ["tier"], []])


@query(_cube_sql([("c_nationkey", "NULL"), ("NULL", "tier")]))
def seq_grouping_sets(cat):
    return _grouped(cat, [["c_nationkey"], ["tier"]])


@query(f"WITH {TIER}, {INCIDENT}, {ACTION} SELECT 'tier' AS name, count(DISTINCT t) AS n_points FROM (SELECT vt_begin t FROM tier UNION ALL SELECT vt_end FROM tier) UNION ALL SELECT 'incident', count(DISTINCT t) FROM (SELECT vt_begin t FROM incident UNION ALL SELECT vt_end FROM incident) UNION ALL SELECT 'action', count(DISTINCT t) FROM (SELECT vt_begin t FROM action UNION ALL SELECT vt_end FROM action)")
def endpoint_counts(cat):
    """Change points of each stamped name: what the chooser's estimates stand for."""
    out = None
    for name in ("tier", "incident", "action"):
        points = cat.document("crm").tables[name].select(F.explode(F.array(B, E)).alias("t"))
        row = points.agg(F.lit(name).alias("name"), F.countDistinct("t").alias("n_points"))
        out = row if out is None else out.unionByName(row)
    return out


# -- joins and conventional set operations ------------------------------------------------------


@query(f"WITH {TIER}, {INCIDENT} SELECT c_custkey, tier, o_orderkey, greatest(t.vt_begin, i.vt_begin) vt_begin, least(t.vt_end, i.vt_end) vt_end FROM tier t JOIN incident i USING (c_custkey) WHERE t.vt_begin < i.vt_end AND i.vt_begin < t.vt_end AND date_diff('day', i.vt_begin, i.vt_end) > 100")
def seq_theta(cat):
    """A join whose further condition is no equality: it stays a filter of the keyed join."""
    i = publish.crm_incident(cat).where(F.expr(f"timestampdiff(DAY, {B}, {E})") > 100)
    return joins.seq_join(publish.crm_tier(cat), i, ["c_custkey"])


@query(f"WITH {TIER}, {INCIDENT} SELECT c_custkey, tier, o_orderkey FROM tier t JOIN incident i USING (c_custkey) WHERE t.vt_begin <= {AT} AND t.vt_end > {AT} AND i.vt_begin <= {AT} AND i.vt_end > {AT}")
def snapshot_join(cat):
    at = instant(NOW)
    return timeslice(publish.crm_tier(cat), at).select("c_custkey", "tier").join(timeslice(publish.crm_incident(cat), at).select("c_custkey", "o_orderkey"), "c_custkey")


def _snapshots(cat) -> tuple[DataFrame, DataFrame]:
    tier = publish.crm_tier(cat)
    return tuple(tier.where(contains_instant(instant(t))).select("c_custkey", "tier") for t in (NOW, LATER))


_TWO = f"WITH {TIER}, a AS (SELECT c_custkey, tier FROM tier WHERE vt_begin <= {AT} AND vt_end > {AT}), b AS (SELECT c_custkey, tier FROM tier WHERE vt_begin <= TIMESTAMP '{LATER}' AND vt_end > TIMESTAMP '{LATER}') FROM a "


@query(_TWO + "UNION FROM b")
def conv_union(cat):
    a, b = _snapshots(cat)
    return a.union(b).distinct()


@query(_TWO + "INTERSECT FROM b")
def conv_intersect(cat):
    a, b = _snapshots(cat)
    return a.intersect(b)


@query(_TWO + "EXCEPT FROM b")
def conv_except(cat):
    a, b = _snapshots(cat)
    return a.subtract(b)


# -- scalar functions ---------------------------------------------------------------------------


@query("SELECT o_orderkey, round(o_totalprice, 1) AS rounded, floor(o_totalprice)::BIGINT AS low, ceil(o_totalprice)::BIGINT AS high, abs(-o_totalprice) AS positive, CASE WHEN o_orderkey % 3 = 0 THEN NULL ELSE round(o_totalprice / (o_orderkey % 3), 6) END AS divided, greatest(o_orderkey, o_custkey) AS larger, (o_orderkey % 7) AS rest FROM orders")
def fn_math(cat):
    price, key = F.col("o_totalprice"), F.col("o_orderkey")
    return cat.table("orders").select(
        "o_orderkey", F.round(price, 1).alias("rounded"), F.floor(price).alias("low"), F.ceil(price).alias("high"), F.abs(-price).alias("positive"),
        F.round(F.try_divide(price, key % 3), 6).alias("divided"), F.greatest("o_orderkey", "o_custkey").alias("larger"), (key % 7).alias("rest"),
    )


@query("""WITH w AS (SELECT doc_id, list_filter(string_split(text, ' '), lambda x: x <> '') a FROM documents WHERE text IS NOT NULL)
  SELECT doc_id, len(a)::INT AS n, len(list_distinct(a))::INT AS n_distinct, len(list_filter(a, lambda x: length(x) > 6))::INT AS n_long, coalesce(list_sum(list_transform(a, lambda x: length(x))), 0)::BIGINT AS letters, len(list_filter(a, lambda x: length(x) > 12)) > 0 AS any_long FROM w""")
def fn_array(cat):
    a = F.filter(F.split("text", " ", -1), lambda x: x != "")
    words = cat.table("documents").where("text is not null").select("doc_id", a.alias("a"))
    return words.select(
        "doc_id", F.size("a").alias("n"), F.size(F.array_distinct("a")).alias("n_distinct"), F.size(F.filter("a", lambda x: F.length(x) > 6)).alias("n_long"),
        F.aggregate("a", F.lit(0).cast("long"), lambda s, x: s + F.length(x)).alias("letters"), F.exists("a", lambda x: F.length(x) > 12).alias("any_long"),
    )


@query(f"WITH {TIER}, n AS (SELECT c_custkey, tier, count(*) k FROM tier GROUP BY ALL) SELECT c_custkey, count(*) FILTER (k > 1)::INT AS repeated, sum(k * 2)::BIGINT AS doubled, string_agg(tier, ',' ORDER BY tier) AS names FROM n GROUP BY 1")
def fn_map(cat):
    """An attribute bag for each customer, as a map."""
    counts = publish.crm_tier(cat).groupBy("c_custkey", "tier").agg(F.count("*").alias("k"))
    bag = counts.groupBy("c_custkey").agg(F.map_from_entries(F.collect_list(F.struct("tier", "k"))).alias("m"))
    twice = F.transform_values("m", lambda _, v: v * 2)
    return bag.select(
        "c_custkey", F.size(F.map_filter("m", lambda _, v: v > 1)).alias("repeated"),
        F.aggregate(F.map_values(twice), F.lit(0).cast("long"), lambda s, x: s + x).alias("doubled"), F.array_join(F.array_sort(F.map_keys("m")), ",").alias("names"),
    )


@query(f"WITH {TIER} SELECT c_custkey, tier, vt_begin, least(vt_end, vt_begin + INTERVAL 30 DAY) AS vt_end FROM tier")
def fn_struct(cat):
    """A period as one value: a field replaced, another dropped, then unpacked."""
    period = F.struct(B, E, F.lit(1).alias("mark")).withField(E, F.least(E, F.expr(f"{B} + interval 30 day"))).dropFields("mark")
    return publish.crm_tier(cat).select("c_custkey", "tier", period.alias("p")).select("c_custkey", "tier", "p.*")


@query("SELECT event_id, CASE WHEN event_type = 'purchase' THEN 'sale' WHEN event_type IN ('view', 'click') THEN 'visit' ELSE 'other' END AS kind, nullif(event_type, 'view') AS unseen, coalesce(nullif(event_type, 'view'), 'seen') AS seen, TRY_CAST(event_type AS DOUBLE) AS number FROM events")
def fn_conditional(cat):
    kind = F.when(F.col("event_type") == "purchase", "sale").when(F.col("event_type").isin("view", "click"), "visit").otherwise("other")
    unseen = F.nullif("event_type", F.lit("view"))
    return cat.table("events").select("event_id", kind.alias("kind"), unseen.alias("unseen"), F.coalesce(unseen, F.lit("seen")).alias("seen"), F.col("event_type").try_cast("double").alias("number"))


__all__ = ["LATER"]
