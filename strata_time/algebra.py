"""Operators around the methods, each as a query over the published views, with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from strata_time.functions.periods import B, E, check_periods, clip_to_window, duration_days, relations, timeslice, valid_during
from strata_time.model.period import instant
from strata_time.operators import aggregates as agg
from strata_time.operators import joins
from strata_time.operators.coalesce import coalesce_values, coalesce_versions, is_coalesced, pandas_coalesce
from strata_time.plans.parse import parse_query
from strata_time.plans.stratum import run_sequenced
from strata_time.sources import publish
from strata_time.sources.catalog import check_containment
from strata_time.workloads import ACTION, CRM_WINDOW, EVENTS, INCIDENT, NOW, TIER, islands

Query = Callable[[SparkSession, str], DataFrame]
_found: dict[str, Query] = {}
_sql: dict[str, str] = {}


def query(sql: str | None = None) -> Callable[[Query], Query]:
    """Register a function that takes a catalog under its own name."""

    def keep(f):
        _found[f.__name__] = lambda spark, sf_dir: f(publish.open_catalog(spark, sf_dir))
        if sql is not None:
            _sql[f.__name__] = sql
        return f

    return keep


W0, W1 = f"TIMESTAMP '{CRM_WINDOW.begin}'", f"TIMESTAMP '{CRM_WINDOW.end}'"
AT = f"TIMESTAMP '{NOW}'"

# -- filters and projections -------------------------------------------------------------------


@query(f"WITH {TIER} SELECT * FROM tier WHERE vt_begin <= {AT} AND vt_end > {AT}")
def filter_timeslice(cat):
    return timeslice(publish.crm_tier(cat), instant(NOW))


@query(f"WITH {TIER} SELECT * FROM tier WHERE vt_begin < {W1} AND vt_end > {W0}")
def filter_window(cat):
    return valid_during(publish.crm_tier(cat), CRM_WINDOW)


@query(f"WITH {INCIDENT} SELECT c_custkey, o_orderkey, greatest(vt_begin, {W0}) vt_begin, least(vt_end, {W1}) vt_end FROM incident WHERE vt_begin < {W1} AND vt_end > {W0}")
def clip_window(cat):
    return clip_to_window(publish.crm_incident(cat), CRM_WINDOW)


@query(f"WITH {TIER} SELECT tier, sum(date_diff('day', vt_begin, vt_end))::BIGINT AS days, max(date_diff('day', vt_begin, vt_end))::BIGINT AS longest FROM tier GROUP BY 1")
def proj_duration(cat):
    return publish.crm_tier(cat).groupBy("tier").agg(F.sum(duration_days()).alias("days"), F.max(duration_days()).alias("longest"))


@query("SELECT ''::VARCHAR AS name, ''::VARCHAR AS node_id, TIMESTAMP '2000-01-01' vt_begin, TIMESTAMP '2000-01-01' vt_end WHERE false")
def check_containment_ship(cat):
    return check_containment(cat.document("ship"))


@query(f"WITH {TIER} SELECT * FROM tier WHERE vt_begin >= vt_end")
def check_period_bounds(cat):
    return check_periods(publish.crm_tier(cat))


_RELATIONS = {
    "before": "e1 < b2", "meets": "e1 = b2", "overlaps": "b1 < b2 AND e1 > b2 AND e1 < e2", "starts": "b1 = b2 AND e1 < e2", "during": "b1 > b2 AND e1 < e2",
    "finishes": "b1 > b2 AND e1 = e2", "equals": "b1 = b2 AND e1 = e2", "after": "b1 > e2", "met_by": "b1 = e2", "overlapped_by": "b1 > b2 AND b1 < e2 AND e1 > e2",
    "started_by": "b1 = b2 AND e1 > e2", "contains": "b1 < b2 AND e1 > e2", "finished_by": "b1 < b2 AND e1 = e2",
}


@query(f"WITH {TIER}, {INCIDENT}, p AS (SELECT t.vt_begin b1, t.vt_end e1, i.vt_begin b2, i.vt_end e2 FROM tier t JOIN incident i USING (c_custkey)) SELECT " + ", ".join(f'count(*) FILTER ({v}) AS "{k}"' for k, v in _RELATIONS.items()) + " FROM p")
def period_relations(cat):
    t = publish.crm_tier(cat).select("c_custkey", F.col(B).alias("b1"), F.col(E).alias("e1"))
    i = publish.crm_incident(cat).select("c_custkey", F.col(B).alias("b2"), F.col(E).alias("e2"))
    named = relations(*(F.col(c) for c in ("b1", "e1", "b2", "e2")))
    return t.join(i, "c_custkey").agg(*[F.count(F.when(v, 1)).alias(k) for k, v in named.items()])


# -- joins -------------------------------------------------------------------------------------

_PAIR = f"WITH {TIER}, {INCIDENT}, met AS (SELECT c_custkey, tier, o_orderkey, greatest(t.vt_begin, i.vt_begin) vt_begin, least(t.vt_end, i.vt_end) vt_end FROM tier t JOIN incident i USING (c_custkey) WHERE t.vt_begin < i.vt_end AND i.vt_begin < t.vt_end)"
_COVER = f", cover AS ({islands('(SELECT c_custkey, vt_begin, vt_end FROM incident)', 'c_custkey')}), tcover AS ({islands('(SELECT c_custkey, vt_begin, vt_end FROM tier)', 'c_custkey')})"


def _open(rows: str, cover: str, columns: str) -> str:
    """Parts of rows that a coalesced cover leaves open."""
    return f"""SELECT {columns}, greatest(r.vt_begin, g.b) vt_begin, least(r.vt_end, g.e) vt_end FROM {rows} r JOIN (
        SELECT c_custkey, coalesce(lag(vt_end) OVER w, TIMESTAMP '0001-01-01') b, vt_begin e FROM {cover} WINDOW w AS (PARTITION BY c_custkey ORDER BY vt_begin)
        UNION ALL SELECT c_custkey, max(vt_end), TIMESTAMP '9999-12-31' FROM {cover} GROUP BY 1
        UNION ALL SELECT DISTINCT c_custkey, TIMESTAMP '0001-01-01', TIMESTAMP '9999-12-31' FROM {rows} WHERE c_custkey NOT IN (SELECT c_custkey FROM {cover})) g USING (c_custkey) WHERE r.vt_begin < g.e AND g.b < r.vt_end"""


def _joined(cat, how: str, hint: str | None = None) -> DataFrame:
    return joins.seq_join(publish.crm_tier(cat), publish.crm_incident(cat), ["c_custkey"], how, hint)


for _hint in (None, "broadcast", "merge", "shuffle_hash"):
    _name = "seq_join_inner" if _hint is None else f"seq_join_{_hint}"
    _found[_name] = lambda spark, sf_dir, h=_hint: _joined(publish.open_catalog(spark, sf_dir), "inner", h)
    _sql[_name] = _PAIR + " SELECT * FROM met"


@query(_PAIR + _COVER + " SELECT * FROM met UNION ALL SELECT c_custkey, tier, NULL, vt_begin, vt_end FROM (" + _open("tier", "cover", "c_custkey, tier") + ")")
def seq_join_left(cat):
    return _joined(cat, "left")


@query(_PAIR + _COVER + " SELECT * FROM met UNION ALL SELECT c_custkey, tier, NULL, vt_begin, vt_end FROM (" + _open("tier", "cover", "c_custkey, tier") + ") UNION ALL SELECT c_custkey, NULL, o_orderkey, vt_begin, vt_end FROM (" + _open("incident", "tcover", "c_custkey, o_orderkey") + ")")
def seq_join_full(cat):
    return _joined(cat, "full")


@query(_PAIR + _COVER + " SELECT c_custkey, tier, greatest(t.vt_begin, c.vt_begin) vt_begin, least(t.vt_end, c.vt_end) vt_end FROM tier t JOIN cover c USING (c_custkey) WHERE t.vt_begin < c.vt_end AND c.vt_begin < t.vt_end")
def seq_semi(cat):
    return _joined(cat, "semi")


@query(_PAIR + _COVER + " " + _open("tier", "cover", "c_custkey, tier"))
def seq_anti(cat):
    return _joined(cat, "anti")


_QUALITY = "q AS (SELECT source, doc_id, quality, TIMESTAMP '2024-01-01' + to_days((row_number() OVER (PARTITION BY source ORDER BY doc_id) - 1)::INT) vt_begin, TIMESTAMP '2024-01-01' + to_days((row_number() OVER (PARTITION BY source ORDER BY doc_id))::INT) vt_end FROM documents JOIN labels USING (doc_id))"


@query(f"WITH {_QUALITY} SELECT l.doc_id, r.doc_id AS other_id, greatest(l.vt_begin, r.vt_begin) vt_begin, least(l.vt_end, r.vt_end) vt_end FROM q l JOIN q r ON l.vt_begin < r.vt_end AND r.vt_begin < l.vt_end AND l.doc_id < r.doc_id")
def interval_join(cat):
    q = publish.quality_ver(cat).select("doc_id", B, E)
    return joins.interval_join(q, q.withColumnRenamed("doc_id", "other_id"), "day").where("doc_id < other_id").select("doc_id", "other_id", B, E)


@query(f"WITH {TIER} SELECT o_orderkey, o_custkey c_custkey, o_orderdate, tier FROM orders JOIN tier ON o_custkey = c_custkey AND vt_begin <= o_orderdate AND vt_end > o_orderdate")
def point_in_period_join(cat):
    orders = cat.table("orders").select("o_orderkey", F.col("o_custkey").alias("c_custkey"), "o_orderdate")
    return joins.point_join(orders, "o_orderdate", publish.crm_tier(cat), ["c_custkey"])


@query("SELECT p.user_id, p.event_id, p.ts, v.value AS last_view FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND v.ts <= p.ts")
def asof_join(cat):
    events = cat.table("events")
    views = events.where("event_type = 'view'").select("user_id", "ts", F.col("value").alias("last_view"))
    return joins.asof_join(events.where("event_type = 'purchase'").select("user_id", "event_id", "ts"), views, ["user_id"], "ts", "ts", ["last_view"])


# -- aggregates --------------------------------------------------------------------------------


def _sweep_sql(rows: str, keys: str, value: str | None = None) -> str:
    k = f"{keys}, " if keys else ""
    part = f"PARTITION BY {keys} " if keys else ""
    v = f", sum(v) v" if value else ""
    return f"""d AS (SELECT {k}t, sum(x) x{v} FROM (SELECT {k}vt_begin t, 1 x{f", {value} v" if value else ""} FROM {rows} UNION ALL SELECT {k}vt_end, -1{f", -{value}" if value else ""} FROM {rows}) GROUP BY ALL),
      swept AS (SELECT * FROM (SELECT {k}t vt_begin, lead(t) OVER w vt_end, (sum(x) OVER w)::BIGINT n{", (sum(v) OVER w)::BIGINT s" if value else ""} FROM d WINDOW w AS ({part}ORDER BY t)) WHERE vt_end IS NOT NULL AND n > 0)"""


@query(f"WITH {TIER}, {_sweep_sql('tier', 'tier')} SELECT * FROM swept")
def seq_group_agg(cat):
    return agg.sweep_aggregate(publish.crm_tier(cat), ["tier"])


@query(f"WITH {INCIDENT}, {_sweep_sql('incident', '')} SELECT * FROM swept")
def seq_count(cat):
    return agg.sweep_aggregate(publish.crm_incident(cat), [])


@query(f"WITH {ACTION}, {_sweep_sql('action', '', 'action_no')} SELECT vt_begin, vt_end, n, s, round(s / n, 6) AS mean FROM swept")
def seq_sum_avg(cat):
    return agg.sweep_aggregate(publish.crm_action(cat), [], "action_no").withColumn("mean", F.round(F.col("s") / F.col("n"), 6))


_PIECES = f"WITH {EVENTS}, p AS (SELECT user_id, vt_begin t FROM ver UNION SELECT user_id, vt_end FROM ver), c AS (SELECT user_id, t, lead(t) OVER (PARTITION BY user_id ORDER BY t) e FROM p)"


@query(_PIECES + " SELECT user_id, t vt_begin, e vt_end, min(value) AS low, max(value) AS high FROM ver JOIN c USING (user_id) WHERE e IS NOT NULL AND vt_begin <= t AND vt_end >= e GROUP BY ALL")
def seq_min_max(cat):
    return agg.piece_aggregate(publish.siblings_ver(cat), ["user_id"], F.min("value").alias("low"), F.max("value").alias("high"))


@query(_PIECES + " SELECT user_id, t vt_begin, e vt_end, string_agg(event_type, ',' ORDER BY event_type) AS kinds FROM ver JOIN c USING (user_id) WHERE e IS NOT NULL AND vt_begin <= t AND vt_end >= e GROUP BY ALL")
def seq_collect(cat):
    return agg.piece_aggregate(publish.siblings_ver(cat), ["user_id"], F.array_join(F.array_sort(F.collect_list("event_type")), ",").alias("kinds"))


@query(f"WITH {TIER}, v AS ({islands('(SELECT tier, vt_begin, vt_end FROM tier)', 'tier')}), {_sweep_sql('v', '')} SELECT * FROM swept")
def seq_count_distinct(cat):
    return agg.count_distinct_sweep(publish.crm_tier(cat), [], "tier")


_GROUPS = "j AS (SELECT c_nationkey, tier, vt_begin, vt_end, 1 x FROM tier JOIN customer USING (c_custkey))"


@query(
    f"WITH {TIER}, {_GROUPS}, d AS (SELECT *, 1 x FROM (SELECT 0 set_no, c_nationkey, tier, vt_begin, vt_end FROM j UNION ALL SELECT 1, c_nationkey, NULL, vt_begin, vt_end FROM j UNION ALL SELECT 2, NULL, NULL, vt_begin, vt_end FROM j)), "
    "e AS (SELECT set_no, c_nationkey, tier, t, sum(x) x FROM (SELECT set_no, c_nationkey, tier, vt_begin t, 1 x FROM d UNION ALL SELECT set_no, c_nationkey, tier, vt_end, -1 FROM d) GROUP BY ALL) "
    "SELECT * FROM (SELECT set_no, c_nationkey, tier, t vt_begin, lead(t) OVER w vt_end, (sum(x) OVER w)::BIGINT n FROM e WINDOW w AS (PARTITION BY set_no, c_nationkey, tier ORDER BY t)) WHERE vt_end IS NOT NULL AND n > 0"
)
def seq_rollup(cat):
    rows = publish.crm_tier(cat).join(publish.crm_customer(cat).select("c_custkey", "c_nationkey"), "c_custkey").withColumn("one", F.lit(1))
    return agg.grouping_sweep(rows, [["c_nationkey", "tier"], ["c_nationkey"], []], "one").drop("s")


@query(f"WITH {TIER}, c AS ({islands('(SELECT c_custkey, tier, vt_begin, vt_end FROM tier)', 'c_custkey, tier')}) SELECT c_custkey, tier, sum(date_diff('day', vt_begin, vt_end))::BIGINT AS days FROM c GROUP BY ALL")
def total_valid_time(cat):
    return coalesce_values(publish.crm_tier(cat), ["c_custkey", "tier"]).groupBy("c_custkey", "tier").agg(F.sum(duration_days()).alias("days"))


@query(f"WITH {ACTION} SELECT o_orderkey, round(sum(action_no * date_diff('day', vt_begin, vt_end)) / sum(date_diff('day', vt_begin, vt_end)), 6) AS avg_over_time FROM action GROUP BY 1")
def duration_weighted_avg(cat):
    return agg.duration_weighted_avg(publish.crm_action(cat), ["o_orderkey"], "action_no").select("o_orderkey", F.round("avg_over_time", 6).alias("avg_over_time"))


# -- windows, coalescing, set operations -------------------------------------------------------


@query(f"WITH {TIER} SELECT c_custkey, tier, vt_begin, row_number() OVER (PARTITION BY c_custkey ORDER BY vt_begin)::INT AS version FROM tier")
def win_version_number(cat):
    return publish.crm_tier(cat).select("c_custkey", "tier", B, F.row_number().over(Window.partitionBy("c_custkey").orderBy(B)).alias("version"))


@query(f"WITH {EVENTS} {islands('(SELECT user_id, event_type, vt_begin, vt_end FROM state)', 'user_id, event_type')}")
def coalesce_value_mode(cat):
    return coalesce_values(publish.state_ver(cat), ["user_id", "event_type"])


@query(f"WITH {EVENTS} {islands('(SELECT user_id, event_type, vt_begin, vt_end FROM state)', 'user_id, event_type')}")
def coalesce_version_mode(cat):
    return coalesce_versions(publish.state_ver(cat), ["user_id", "event_type"])


@query(f"WITH {EVENTS} {islands('(SELECT user_id, event_type, vt_begin, vt_end FROM state)', 'user_id, event_type')}")
def pandas_coalesced(cat):
    return pandas_coalesce(publish.state_ver(cat), ["user_id", "event_type"])


@query(f"WITH {EVENTS} SELECT count(*) AS n_rows, count(*) FILTER (prev >= vt_begin) AS n_touching FROM (SELECT *, max(vt_end) OVER (PARTITION BY user_id, event_type ORDER BY vt_begin ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) prev FROM state)")
def coalescedness(cat):
    return is_coalesced(publish.state_ver(cat), ["user_id", "event_type"])


_SETS = f"WITH {TIER}, {INCIDENT}, a AS ({islands('(SELECT c_custkey, vt_begin, vt_end FROM tier WHERE tier = ' + chr(39) + 'gold' + chr(39) + ')', 'c_custkey')}), b AS ({islands('(SELECT c_custkey, vt_begin, vt_end FROM incident)', 'c_custkey')})"


def _set_sql(kind: str) -> str:
    test = {"union": "x + y > 0", "intersect": "x > 0 AND y > 0", "except": "x > 0 AND y = 0"}[kind]
    marks = ", m AS (SELECT c_custkey, t, sum(x) x, sum(y) y FROM (SELECT c_custkey, vt_begin t, 1 x, 0 y FROM a UNION ALL SELECT c_custkey, vt_end, -1, 0 FROM a UNION ALL SELECT c_custkey, vt_begin, 0, 1 FROM b UNION ALL SELECT c_custkey, vt_end, 0, -1 FROM b) GROUP BY ALL)"
    line = ", l AS (SELECT c_custkey, t vt_begin, lead(t) OVER w vt_end, sum(x) OVER w x, sum(y) OVER w y FROM m WINDOW w AS (PARTITION BY c_custkey ORDER BY t))"
    return _SETS + marks + line + " " + islands(f"(SELECT c_custkey, vt_begin, vt_end FROM l WHERE vt_end IS NOT NULL AND {test})", "c_custkey")


for _kind in ("union", "intersect", "except"):
    _found[f"seq_{_kind}"] = lambda spark, sf_dir, k=_kind: joins.seq_setop(
        publish.crm_tier(c := publish.open_catalog(spark, sf_dir)).where("tier = 'gold'").select("c_custkey", B, E), publish.crm_incident(c).select("c_custkey", B, E), ["c_custkey"], k
    )
    _sql[f"seq_{_kind}"] = _set_sql(_kind)


@query(f"WITH {TIER}, c AS ({islands('(SELECT c_custkey, vt_begin, vt_end FROM tier)', 'c_custkey')}) SELECT * FROM (SELECT c_custkey, vt_end AS vt_begin, lead(vt_begin) OVER (PARTITION BY c_custkey ORDER BY vt_begin) vt_end FROM c) WHERE vt_end IS NOT NULL")
def period_complement(cat):
    return joins.complement(publish.crm_tier(cat), ["c_custkey"])


@query(f"WITH {INCIDENT} SELECT o_orderkey, date_diff('day', vt_begin, vt_end)::BIGINT AS days FROM incident ORDER BY days DESC, o_orderkey LIMIT 20")
def limit_longest(cat):
    return publish.crm_incident(cat).select("o_orderkey", duration_days().cast("long").alias("days")).orderBy(F.desc("days"), "o_orderkey").limit(20)


# -- paths, predicates, functions --------------------------------------------------------------


def _path(name: str, text: str, sql: str, *methods: str) -> None:
    for m in methods:
        _found[f"{name}__{m}"] = lambda spark, sf_dir, m=m: run_sequenced(parse_query(text).body, publish.open_catalog(spark, sf_dir), CRM_WINDOW, {"s2": "selected", "s3": "copying", "s4": "inplace", "s5": "idiomatic"}[m]).select(F.col("i_node").alias("node_id"), B, E)
        _sql[f"{name}__{m}"] = sql


_CUT = f"greatest(vt_begin, {W0}) vt_begin, least(vt_end, {W1}) vt_end"
_IN = f"vt_begin < {W1} AND vt_end > {W0}"
_path("path_descendant", 'document("crm")//customer//action', f"WITH {ACTION} SELECT 'c:' || c_custkey || '/i:' || o_orderkey || '/a:' || action_no AS node_id, {_CUT} FROM action WHERE {_IN}", "s3", "s4", "s5")
_path("path_parent", 'document("crm")//action/parent::incident', f"WITH {INCIDENT}, {ACTION}, x AS (SELECT 'c:' || c_custkey || '/i:' || o_orderkey AS node_id, {_CUT} FROM action WHERE {_IN}) {islands('x', 'node_id')}", "s2", "s4")
_path("quant_some", 'document("crm")//customer[some $i in incident/action satisfies $i = 7]', f"WITH {ACTION}, x AS (SELECT 'c:' || c_custkey AS node_id, {_CUT} FROM action WHERE {_IN} AND l_partkey = 7) {islands('x', 'node_id')}", "s3", "s4")
_path("filter_exists", 'document("crm")//customer[exists(incident)]', f"WITH {INCIDENT}, x AS (SELECT 'c:' || c_custkey AS node_id, {_CUT} FROM incident WHERE {_IN}) {islands('x', 'node_id')}", "s2", "s3", "s4", "s5")


@query("SELECT event_id, (props::JSON->>'k')::INT AS k FROM events")
def json_props(cat):
    return cat.table("events").select("event_id", F.from_json("props", "k INT")["k"].alias("k"))


@query("SELECT c_custkey, upper(substr(c_name, 1, 4)) AS head, length(c_name)::INT AS size, concat_ws('-', c_mktsegment, c_nationkey::VARCHAR) AS place FROM customer")
def fn_string(cat):
    return cat.table("customer").select("c_custkey", F.upper(F.substring("c_name", 1, 4)).alias("head"), F.length("c_name").alias("size"), F.concat_ws("-", "c_mktsegment", F.col("c_nationkey").cast("string")).alias("place"))


@query("SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS month, year(o_orderdate)::INT AS y, date_diff('day', TIMESTAMP '1995-01-01', o_orderdate)::BIGINT AS days FROM orders")
def fn_datetime(cat):
    return cat.table("orders").select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("month"), F.year("o_orderdate").alias("y"), F.expr("timestampdiff(DAY, timestamp_ntz'1995-01-01', o_orderdate)").alias("days"))


@query("SELECT c_custkey, md5(c_name) AS m, sha256(c_name) AS s FROM customer")
def fn_hash(cat):
    return cat.table("customer").select("c_custkey", F.md5("c_name").alias("m"), F.sha2("c_name", 256).alias("s"))


@query(f"WITH {TIER}, {INCIDENT} SELECT c_custkey, (SELECT count(*) FROM tier t WHERE t.c_custkey = c.c_custkey) AS n_tiers, (SELECT count(*) FROM incident i WHERE i.c_custkey = c.c_custkey) AS n_incidents FROM customer c")
def publish_crm_nested(cat):
    """One row a tree, its versions and incidents as arrays."""
    period = lambda *c: F.array_sort(F.collect_list(F.struct(B, E, *c)))
    tiers = publish.crm_tier(cat).groupBy("c_custkey").agg(period("tier").alias("tiers"))
    incidents = publish.crm_incident(cat).groupBy("c_custkey").agg(period("o_orderkey").alias("incidents"))
    nested = publish.crm_customer(cat).select("c_custkey").join(tiers, "c_custkey", "left").join(incidents, "c_custkey", "left")
    size = lambda c: F.coalesce(F.size(c), F.lit(0)).cast("long")
    return nested.select("c_custkey", F.when(F.col("tiers").isNull(), 0).otherwise(size("tiers")).cast("long").alias("n_tiers"), F.when(F.col("incidents").isNull(), 0).otherwise(size("incidents")).cast("long").alias("n_incidents"))


@query(
    f"""WITH {TIER}, {INCIDENT}, {ACTION} SELECT 'crm' AS doc, 'tier' AS name, count(*) AS n FROM tier UNION ALL SELECT 'crm', 'incident', count(*) FROM incident UNION ALL SELECT 'crm', 'action', count(*) FROM action
      UNION ALL SELECT 'crm', 'customer', count(*) FROM customer UNION ALL SELECT 'uniform', 'region', count(*) FROM region UNION ALL SELECT 'uniform', 'nation', count(*) FROM nation UNION ALL SELECT 'uniform', 'supplier', count(*) FROM supplier
      UNION ALL SELECT 'state', 'user', count(DISTINCT user_id) FROM events UNION ALL SELECT 'state', 'state', count(*) FROM events UNION ALL SELECT 'ship', 'order', count(DISTINCT l_orderkey) FROM lineitem UNION ALL SELECT 'ship', 'item', count(*) FROM lineitem
      UNION ALL SELECT 'dialogue', 'conversation', count(DISTINCT conv_id) FROM conversations UNION ALL SELECT 'dialogue', unnest(['turn', 'role', 'text']), (SELECT count(*) FROM conversations)
      UNION ALL SELECT 'quality', 'source', count(DISTINCT source) FROM documents JOIN labels USING (doc_id) UNION ALL SELECT 'quality', unnest(['document', 'quality']), (SELECT count(*) FROM documents JOIN labels USING (doc_id))"""
)
def publish_profile(cat):
    out = None
    for name in ("crm", "uniform", "state", "ship", "dialogue", "quality"):
        for n, t in cat.document(name).tables.items():
            row = t.agg(F.lit(name).alias("doc"), F.lit(n).alias("name"), F.count("*").alias("n"))
            out = row if out is None else out.unionByName(row)
    return out


def queries() -> dict[str, Query]:
    return dict(_found)


def oracle_sql() -> dict[str, str]:
    return dict(_sql)
