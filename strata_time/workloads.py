"""The workloads: each query by every method that may answer it, with one SQL text for all."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace
from functools import reduce

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from strata_time.functions.periods import B, E, clip_to_window
from strata_time.model.period import Period, instant
from strata_time.operators.aggregates import avg_of_counts, history
from strata_time.operators.coalesce import coalesce_values
from strata_time.operators.points import fragment
from strata_time.plans.analyze import documents_of
from strata_time.plans.parse import parse_query
from strata_time.plans.stratum import coalesced, constant_periods, dispatch, fold_computed, run_current, run_sequenced, run_stored, slice_sequenced
from strata_time.plans.syntax import inline
from strata_time.sources import publish
from strata_time.sources.catalog import Catalog, Document, node

SHORT = {"s1": "maximal", "s2": "selected", "s3": "copying", "s4": "inplace", "s5": "idiomatic", "b1": "unfold"}
CRM_WINDOW = Period("1997-03-01", "1998-03-01")
EVENT_WINDOW = Period("2024-01-10", "2024-01-11")
NOW = "1998-07-01"
LEDGER_AT_ONCE = 4  # methods that cost_ledger evaluates at a time

GOLD = 'avg(for $c in document("crm")//customer[@tier = "gold"] return count($c/incident))'
ALL = 'avg(for $c in document("crm")//customer return count($c/incident))'
TEXT = {
    "history_gold_avg": GOLD,
    "history_avg_all": ALL,
    "history_gold_avg_window": GOLD,
    "adv_uniform_wildcard": 'document("uniform")//nation/*',
    "adv_apex": 'document("apex")//customer[@segment = "BUILDING"]',
    "adv_second_child": 'document("siblings")//user/event[2]',
    "adv_second_child_ancestor": 'document("siblings")//user/event[2][ancestor::a]',
    "adv_all_children": 'document("siblings")//user/event',
    "computed_doc_name": 'document(concat("region_", "ASIA"))//customer/order',
    "user_function": 'declare function gold() { document("crm")//customer[@tier = "gold"] }; declare function open($c) { count($c/incident) }; avg(for $c in gold() return open($c))',
    "tt_history": 'count(document("state")//user[@state = "purchase"])',
}
METHODS = {
    "history_gold_avg": "s1 s2 s3 s4 s5 b1",
    "history_avg_all": "s1 s2 s3 s4 s5",
    "history_gold_avg_window": "s1 s2 s3 s4 s5 b1",
    "adv_uniform_wildcard": "s1 s3 s4 s5",
    "adv_apex": "s1 s2 s3 s4 s5",
    "adv_second_child": "s1 s2 s3 s4",
    "adv_second_child_ancestor": "s1 s2 s4",
    "adv_all_children": "s1 s2 s3 s4 s5",
    "computed_doc_name": "s3 s4 s5",
    "user_function": "s1 s2 s3 s4 s5",
    "tt_history": "s4 s5",
}
WINDOWS = {"history_gold_avg_window": CRM_WINDOW, "adv_second_child": EVENT_WINDOW, "adv_second_child_ancestor": EVENT_WINDOW, "adv_all_children": EVENT_WINDOW}


def tree_of(name: str):
    q = parse_query(TEXT[name])
    return fold_computed(inline(q.body, q.functions))


def answer(name: str, method: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = coalesced(slice_sequenced(tree_of(name), publish.open_catalog(spark, sf_dir), WINDOWS.get(name), SHORT[method]))
        if name.startswith("adv") or name == "computed_doc_name":
            return out.select(F.col("i_node").alias("node_id"), F.col("i_value").alias("value"), B, E)
        return out.select(B, E, F.round(F.col("val").cast("double"), 6).alias("val"))

    return run


# -- baselines and variants of the flagship ----------------------------------------------------


def swept(window: Period | None = None, gold: bool = True) -> Callable[[SparkSession, str], DataFrame]:
    """Direct sweep for the average of counts, without a query tree."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        cat = publish.open_catalog(spark, sf_dir)
        parts = publish.crm_incident(cat)
        if gold:
            members = publish.crm_tier(cat).where("tier = 'gold'")
        else:
            whole = publish.crm_tier(cat).select(B, E).unionByName(parts.select(B, E)).agg(F.min(B).alias(B), F.max(E).alias(E))
            whole = whole.unionByName(publish.crm_action(cat).agg(F.min(B).alias(B), F.max(E).alias(E))).agg(F.min(B).alias(B), F.max(E).alias(E))
            members = publish.crm_customer(cat).select("c_custkey").join(F.broadcast(whole))  # one row
        if window is not None:
            members, parts = clip_to_window(members, window), clip_to_window(parts, window)
        return history(avg_of_counts(members, parts, "c_custkey")).select(B, E, F.round("val", 6).alias("val"))

    return run


def handwritten(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same history in plain SQL with range joins, as one writes it without any support."""
    cat = publish.open_catalog(spark, sf_dir)
    publish.crm_tier(cat).where("tier = 'gold'").createOrReplaceTempView("hand_gold")
    publish.crm_incident(cat).createOrReplaceTempView("hand_incident")
    rows = spark.sql("""
        WITH p AS (SELECT vt_begin t FROM hand_gold UNION SELECT vt_end FROM hand_gold UNION SELECT vt_begin FROM hand_incident UNION SELECT vt_end FROM hand_incident),
          cp AS (SELECT t b, lead(t) OVER (ORDER BY t) e FROM p),
          member AS (SELECT DISTINCT cp.b, cp.e, g.c_custkey FROM cp JOIN hand_gold g ON g.vt_begin <= cp.b AND g.vt_end > cp.b WHERE cp.e IS NOT NULL),
          counted AS (SELECT m.b, m.e, m.c_custkey, count(i.o_orderkey) n FROM member m LEFT JOIN hand_incident i
            ON i.c_custkey = m.c_custkey AND i.vt_begin <= m.b AND i.vt_end > m.b GROUP BY ALL)
        SELECT b AS vt_begin, e AS vt_end, avg(n) AS val FROM counted GROUP BY b, e""")
    return history(rows).select(B, E, F.round("val", 6).alias("val"))


def static_gold_avg(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The untimed query on an ordinary document: the state of one day, built without stamps."""
    cat = publish.open_catalog(spark, sf_dir)
    at = instant(NOW)
    gold = publish.crm_tier(cat).where((F.col(B) <= at) & (F.col(E) > at) & (F.col("tier") == "gold")).select("c_custkey").distinct()
    open_ = publish.crm_incident(cat).where((F.col(B) <= at) & (F.col(E) > at)).groupBy("c_custkey").agg(F.count("*").alias("n"))
    return gold.join(open_, "c_custkey", "left").agg(F.round(F.avg(F.coalesce("n", F.lit(0))), 6).alias("val"))


def current_gold_avg(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dispatch("current " + GOLD, publish.open_catalog(spark, sf_dir), NOW).select(F.round("val", 6).alias("val"))


def ever_gold_avg(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dispatch(GOLD, publish.open_catalog(spark, sf_dir)).select(F.round("val", 6).alias("val"))


# -- worked examples ---------------------------------------------------------------------------


def fixture_catalog(spark: SparkSession) -> Catalog:
    """One customer, two tiers, one incident with two actions; the second action's stamp is ours."""
    def rows(text: str) -> DataFrame:
        return spark.sql(f"SELECT id, v, to_timestamp_ntz(b) {B}, to_timestamp_ntz(e) {E} FROM VALUES {text} AS t(id, v, b, e)")

    k, c, i = F.lit(1), F.lit("c:1"), F.lit("c:1/i:1")
    customer = spark.range(1)
    tier = rows("(1, 'gold', '2001-09-19', '2002-03-19'), (2, 'platinum', '2002-03-19', '2003-09-19')")
    incident = rows("(1, 'x', '2002-04-11', '2002-04-29')")
    action = rows("(1, 'a', '2002-04-11', '2002-04-21'), (2, 'b', '2002-04-21', '2002-04-29')")
    tables = {
        "customer": node(customer, "customer", k, k, timed=False),
        "tier": node(tier, "tier", k, F.lit(0), c, "attr", F.col("v")),
        "incident": node(incident, "incident", k, F.col("id"), c, pos=F.col("id")),
        "action": node(action, "action", k, F.col("id"), i, value=F.col("v"), pos=F.col("id")),
    }
    cat = Catalog(spark, "")
    cat.register("crm", lambda _: Document("crm", tables, {"": ("customer",), "customer": ("tier", "incident"), "incident": ("action",)}, ("tier", "incident", "action"), ("tier",)))
    return cat


def gold_is_not_current(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One member: counts in the history and among those ever gold, not now."""
    cat, tree = fixture_catalog(spark), parse_query(GOLD).body
    past = run_sequenced(tree, cat, None, "inplace").select(F.lit("history").alias("mode"), B, E, F.col("val").cast("double").alias("val"))
    none = F.lit(None).cast("timestamp_ntz")
    now = run_current(tree, cat, "2003-01-01").select(F.lit("current").alias("mode"), none.alias(B), none.alias(E), F.col("val").cast("double").alias("val"))
    ever = run_stored(tree, cat).select(F.lit("ever").alias("mode"), none.alias(B), none.alias(E), F.col("val").cast("double").alias("val"))
    return past.unionByName(now.where("val is not null")).unionByName(ever)


def cp_worked(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Constant periods of all tiers: the spans between neighbouring points of the stored periods."""
    return fragment([publish.crm_tier(publish.open_catalog(spark, sf_dir)).select(B, E)], None, "data").select(B, E)


def cp_incident_not_action(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tree with the longest incident (of equal ones the first order) alone: actions cut that incident by one method, not by the other."""
    cat, tree = publish.open_catalog(spark, sf_dir), parse_query(GOLD).body
    longest = F.max(F.struct(F.datediff(F.col(E).cast("date"), F.col(B).cast("date")).alias("n"), (-F.col("o_orderkey")).alias("k"), F.col("c_custkey").alias("tree_key"), F.col(B).alias("ib"), F.col(E).alias("ie"))).alias("x")
    one = publish.crm_incident(cat).agg(longest).select("x.tree_key", "x.ib", "x.ie")
    whole = cat.document("crm")
    tables = {n: t.join(F.broadcast(one), "tree_key", "left_semi") for n, t in whole.tables.items()}  # one row
    cat = Catalog(spark, sf_dir)
    cat.register("crm", lambda _: replace(whole, tables=tables))
    parts = [constant_periods(tree, cat, None, m).join(F.broadcast(one)).where((F.col(B) >= F.col("ib")) & (F.col(E) <= F.col("ie"))).select(F.lit(m).alias("method"), B, E) for m in ("maximal", "selected")]
    return parts[0].unionByName(parts[1])


# -- other workloads ---------------------------------------------------------------------------


def adjacent_equal_average(spark: SparkSession, sf_dir: str) -> DataFrame:
    cat = publish.open_catalog(spark, sf_dir)
    line = avg_of_counts(publish.crm_tier(cat).where("tier = 'gold'"), publish.crm_incident(cat), "c_custkey").persist()
    before = line.agg(F.count("*").alias("n_before"))
    return before.join(F.broadcast(history(line).agg(F.count("*").alias("n_after"))))  # one row each


def tier_moves(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("c_custkey").orderBy(B)
    level = F.expr("case tier when 'silver' then 1 when 'gold' then 2 else 3 end")
    moved = publish.crm_tier(publish.open_catalog(spark, sf_dir)).withColumn("level", level).withColumn("before", F.lag("tier").over(w)).withColumn("step", F.col("level") - F.lag("level").over(w))
    return moved.where("step <> 0").select("c_custkey", B, "before", "tier", F.when(F.col("step") > 0, "up").otherwise("down").alias("move"))


def handoffs(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("o_orderkey").orderBy("action_no")
    chain = publish.crm_action(publish.open_catalog(spark, sf_dir)).withColumn("next_begin", F.lead(B).over(w)).withColumn("next_part", F.lead("l_partkey").over(w))
    return chain.where(F.col("next_begin") == F.col(E)).select("o_orderkey", "action_no", "l_partkey", "next_part", F.col(E).alias("at"))


def order_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Place of each turn in document order, and by an explicit sort, within its constant period."""
    turns = publish.dialogue_turn(publish.open_catalog(spark, sf_dir))
    document = Window.partitionBy(B).orderBy("conv_id", "turn")
    explicit = Window.partitionBy(B).orderBy("role", "conv_id", "turn")
    return turns.select(B, "conv_id", "turn", F.row_number().over(document).alias("pos_document"), F.row_number().over(explicit).alias("pos_explicit"))


def _ledger(cat: Catalog, name: str, short: str) -> DataFrame:
    """workload, method, measure, value of one workload by one method."""
    from strata_time.plans.analyze import text_size

    tree, method = tree_of(name), SHORT[short]
    run = slice_sequenced(tree, cat, WINDOWS.get(name), method)
    (run.rows if run.numbered is None else run.numbered).persist().count()  # its size and its coalescing read it
    measures = [run.size().select(F.lit("K9 rows before coalescing").alias("measure"), "value"), coalesced(run).agg(F.lit("K9 rows after coalescing").alias("measure"), F.count("*").alias("value"))]
    if run.cp is not None:
        measures.append(run.cp.agg(F.lit("K1 constant periods").alias("measure"), F.count("*").alias("value")))
    counts = run.evaluator.counts
    plain = [("K6 query size", text_size(tree, method)), ("K7 clips and prunings", counts.get("clips", 0) + counts.get("prunings", 0)), ("K2 whole slicings", counts.get("whole slicings", 0))]
    measures.append(cat.spark.createDataFrame(plain, "measure string, value long"))
    return reduce(DataFrame.unionByName, measures).select(F.lit(name).alias("workload"), F.lit(method).alias("method"), "measure", "value")


def cost_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    """workload, method, measure, value: what each method's evaluation of the flagship takes.

    The methods do not need each other's answers, and each is a row of short jobs that leave most cores
    idle: a few of them are evaluated at a time. The documents are opened and kept once for all.
    """
    cat = publish.open_catalog(spark, sf_dir)
    todo = [(name, short) for name in ("history_gold_avg_window", "adv_apex") for short in METHODS[name].split() if SHORT[short] != "unfold"]
    for name in {d for n, _ in todo for d in documents_of(tree_of(n), cat.default)}:
        cat.document(name)
    with ThreadPoolExecutor(LEDGER_AT_ONCE) as pool:
        parts = [pool.submit(inheritable_thread_target(spark)(_ledger), cat, *x) for x in todo]
        return reduce(DataFrame.unionByName, [p.result() for p in parts])


# -- registry ----------------------------------------------------------------------------------


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = {f"{n}__{m}": answer(n, m) for n, ms in METHODS.items() for m in ms.split()}
    return found | {
        "history_gold_avg__b2": handwritten,
        "history_gold_avg__x1": swept(),
        "history_avg_all__x1": swept(gold=False),
        "history_gold_avg_window__x1": swept(CRM_WINDOW),
        "static_gold_avg": static_gold_avg,
        "current_gold_avg": current_gold_avg,
        "ever_gold_avg": ever_gold_avg,
        "gold_is_not_current": gold_is_not_current,
        "cp_worked": cp_worked,
        "cp_incident_not_action": cp_incident_not_action,
        "adjacent_equal_average": adjacent_equal_average,
        "tier_moves": tier_moves,
        "handoffs": handoffs,
        "order_classes": order_classes,
        "cost_ledger": cost_ledger,
    }


TIER = """tier AS (SELECT c_custkey, CASE WHEN p >= 300000 THEN 'platinum' WHEN p >= 150000 THEN 'gold' ELSE 'silver' END tier, b AS vt_begin,
  least(coalesce(lead(b) OVER (PARTITION BY c_custkey ORDER BY b), b + INTERVAL 180 DAY), b + INTERVAL 180 DAY) vt_end
  FROM (SELECT o_custkey c_custkey, o_orderdate b, arg_max(o_totalprice, o_orderkey) p FROM orders GROUP BY ALL))"""
INCIDENT = """incident AS (SELECT o_custkey c_custkey, o_orderkey, o_orderdate vt_begin, o_orderdate + to_days(coalesce(q, 7)::INT) vt_end
  FROM orders LEFT JOIN (SELECT l_orderkey, sum(l_quantity) q FROM lineitem GROUP BY 1) ON l_orderkey = o_orderkey)"""
ACTION = """action AS (SELECT o_orderkey, o_custkey c_custkey, no action_no, l_partkey, o_orderdate + to_days((till - q)::INT) vt_begin, o_orderdate + to_days(till::INT) vt_end
  FROM (SELECT l_orderkey, l_partkey, l_quantity q, row_number() OVER w no, sum(l_quantity) OVER (w ROWS UNBOUNDED PRECEDING) till FROM lineitem
    WINDOW w AS (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate)) JOIN orders ON l_orderkey = o_orderkey)"""
EVENTS = """ver AS (SELECT user_id, event_type, event_id, value, ts vt_begin, coalesce(lead(ts) OVER (PARTITION BY user_id, event_type ORDER BY ts), TIMESTAMP '2024-01-31') vt_end FROM events),
  state AS (SELECT user_id, event_type, event_id, ts vt_begin, coalesce(lead(ts) OVER (PARTITION BY user_id ORDER BY ts), TIMESTAMP '2024-01-31') vt_end FROM events)"""


def islands(source: str, keys: str) -> str:
    """Value coalescing of ``source`` (keys, vt_begin, vt_end)."""
    return f"""SELECT {keys}, min(vt_begin) vt_begin, max(vt_end) vt_end FROM (SELECT *, sum(f) OVER (PARTITION BY {keys} ORDER BY vt_begin, vt_end ROWS UNBOUNDED PRECEDING) g
      FROM (SELECT *, CASE WHEN max(vt_end) OVER (PARTITION BY {keys} ORDER BY vt_begin, vt_end ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) >= vt_begin THEN 0 ELSE 1 END f FROM {source})) GROUP BY {keys}, g"""


def line(source: str) -> str:
    """Coalescing of one time line (val, vt_begin, vt_end) of disjoint rows."""
    return f"""SELECT min(vt_begin) vt_begin, max(vt_end) vt_end, round(any_value(val), 6) val FROM (SELECT *, sum(f) OVER (ORDER BY vt_begin ROWS UNBOUNDED PRECEDING) g
      FROM (SELECT *, CASE WHEN lag(vt_end) OVER (ORDER BY vt_begin) = vt_begin AND lag(val) OVER (ORDER BY vt_begin) = val THEN 0 ELSE 1 END f FROM {source})) GROUP BY g"""


def _avg_sql(member: str, window: Period | None = None) -> str:
    cut = lambda t: t if window is None else f"(SELECT * REPLACE (greatest(vt_begin, TIMESTAMP '{window.begin}') AS vt_begin, least(vt_end, TIMESTAMP '{window.end}') AS vt_end) FROM {t} WHERE vt_begin < TIMESTAMP '{window.end}' AND vt_end > TIMESTAMP '{window.begin}')"
    return f"""WITH {TIER}, {INCIDENT}, {ACTION}, hull AS (SELECT min(vt_begin) vt_begin, max(vt_end) vt_end FROM (SELECT vt_begin, vt_end FROM tier UNION ALL SELECT vt_begin, vt_end FROM incident UNION ALL SELECT vt_begin, vt_end FROM action)),
      member AS (SELECT * FROM {cut(member)}), inc AS (SELECT * FROM {cut("incident")}),
      p AS (SELECT vt_begin t FROM member UNION SELECT vt_end FROM member UNION SELECT vt_begin FROM inc UNION SELECT vt_end FROM inc),
      cp AS (SELECT t vt_begin, lead(t) OVER (ORDER BY t) vt_end FROM p),
      m AS (SELECT cp.vt_begin, count(DISTINCT c_custkey) n FROM cp JOIN member g ON g.vt_begin <= cp.vt_begin AND g.vt_end > cp.vt_begin WHERE cp.vt_end IS NOT NULL GROUP BY 1),
      o AS (SELECT cp.vt_begin, count(*) n FROM cp JOIN inc i ON i.vt_begin <= cp.vt_begin AND i.vt_end > cp.vt_begin
        JOIN (SELECT DISTINCT c_custkey, vt_begin, vt_end FROM member) g ON g.c_custkey = i.c_custkey AND g.vt_begin <= cp.vt_begin AND g.vt_end > cp.vt_begin GROUP BY 1),
      rows_ AS (SELECT cp.vt_begin, cp.vt_end, coalesce(o.n, 0) / m.n val FROM cp JOIN m USING (vt_begin) LEFT JOIN o USING (vt_begin))"""


def _gold(window: Period | None = None) -> str:
    return _avg_sql("(SELECT c_custkey, vt_begin, vt_end FROM tier WHERE tier = 'gold')", window) + line("rows_")


_SECOND = f"""WITH {EVENTS}, u AS (SELECT user_id, min(ts) b FROM events GROUP BY 1),
  v AS (SELECT user_id, event_type, event_id, greatest(vt_begin, TIMESTAMP '2024-01-10') vt_begin, least(vt_end, TIMESTAMP '2024-01-11') vt_end FROM ver
    WHERE vt_begin < TIMESTAMP '2024-01-11' AND vt_end > TIMESTAMP '2024-01-10'),
  p AS (SELECT user_id, vt_begin t FROM v UNION SELECT user_id, vt_end FROM v), c AS (SELECT user_id, t, lead(t) OVER (PARTITION BY user_id ORDER BY t) e FROM p),
  w AS (SELECT user_id, event_type, event_id, t vt_begin, e vt_end, row_number() OVER (PARTITION BY user_id, t ORDER BY event_type) nth
    FROM v JOIN c USING (user_id) WHERE e IS NOT NULL AND vt_begin <= t AND vt_end >= e),
  named AS (SELECT CASE WHEN user_id % 2 = 0 THEN 'a' ELSE 'b' END || ':0/u:' || user_id || '/e:' || event_type AS node_id, event_type || '|' || event_id AS value, vt_begin, vt_end, nth FROM w)"""


def oracle_sql() -> dict[str, str]:
    every = _avg_sql("(SELECT c_custkey, vt_begin, vt_end FROM customer, hull)") + line("rows_")
    base = {
        "history_gold_avg": _gold(),
        "user_function": _gold(),
        "history_avg_all": every,
        "history_gold_avg_window": _gold(CRM_WINDOW),
        "adv_uniform_wildcard": "SELECT 'r:' || n_regionkey || '/n:' || n_nationkey || '/s:' || s_suppkey AS node_id, s_name AS value, TIMESTAMP '1995-01-01' vt_begin, TIMESTAMP '2002-01-01' vt_end FROM supplier JOIN nation ON s_nationkey = n_nationkey",
        "adv_apex": "SELECT 'r:' || n_regionkey || '/n:' || n_nationkey || '/c:' || c_custkey AS node_id, c_name AS value, TIMESTAMP '1995-01-01' vt_begin, TIMESTAMP '2003-01-01' vt_end FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE c_mktsegment = 'BUILDING'",
        "adv_second_child": _SECOND + islands("(SELECT node_id, value, vt_begin, vt_end FROM named WHERE nth = 2)", "node_id, value"),
        "adv_second_child_ancestor": _SECOND + islands("(SELECT node_id, value, vt_begin, vt_end FROM named WHERE nth = 2 AND node_id LIKE 'a:%')", "node_id, value"),
        "adv_all_children": _SECOND + islands("(SELECT node_id, value, vt_begin, vt_end FROM named)", "node_id, value"),
        "computed_doc_name": "SELECT 'r:' || n_regionkey || '/n:' || n_nationkey || '/c:' || c_custkey || '/o:' || o_orderkey AS node_id, NULL::VARCHAR AS value, o_orderdate vt_begin, o_orderdate + INTERVAL 1 DAY vt_end FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE r_name = 'ASIA'",
        "tt_history": f"""WITH {EVENTS}, s AS (SELECT user_id, vt_begin, vt_end FROM state WHERE event_type = 'purchase'),
          d AS (SELECT t, sum(x) x FROM (SELECT vt_begin t, 1 x FROM s UNION ALL SELECT vt_end, -1 FROM s UNION ALL SELECT min(vt_begin), 0 FROM state UNION ALL SELECT max(vt_end), 0 FROM state) GROUP BY t),
          rows_ AS (SELECT * FROM (SELECT t vt_begin, lead(t) OVER (ORDER BY t) vt_end, (sum(x) OVER (ORDER BY t))::DOUBLE val FROM d) WHERE vt_end IS NOT NULL)""" + line("rows_"),
    }
    at = f"vt_begin <= TIMESTAMP '{NOW}' AND vt_end > TIMESTAMP '{NOW}'"
    point = f"WITH {TIER}, {INCIDENT}, g AS (SELECT DISTINCT c_custkey FROM tier WHERE tier = 'gold' AND {at}) SELECT round((SELECT count(*) FROM incident WHERE c_custkey IN (FROM g) AND {at}) / (SELECT count(*) FROM g), 6) val"
    found = {f"{n}__{m}": base[n] for n, ms in METHODS.items() for m in ms.split()}
    return found | {
        "history_gold_avg__b2": base["history_gold_avg"],
        "history_gold_avg__x1": base["history_gold_avg"],
        "history_avg_all__x1": every,
        "history_gold_avg_window__x1": base["history_gold_avg_window"],
        "static_gold_avg": point,
        "current_gold_avg": point,
        "ever_gold_avg": f"WITH {TIER}, {INCIDENT}, g AS (SELECT DISTINCT c_custkey FROM tier WHERE tier = 'gold') SELECT round((SELECT count(*) FROM incident WHERE c_custkey IN (FROM g)) / (SELECT count(*) FROM g), 6) val",
        "gold_is_not_current": "SELECT 'history' AS mode, TIMESTAMP '2001-09-19' vt_begin, TIMESTAMP '2002-03-19' vt_end, 0.0::DOUBLE val UNION ALL SELECT 'ever', NULL, NULL, 1.0",
        "cp_worked": f"WITH {TIER}, p AS (SELECT vt_begin t FROM tier UNION SELECT vt_end FROM tier) SELECT t vt_begin, e vt_end FROM (SELECT t, lead(t) OVER (ORDER BY t) e FROM p) WHERE e IS NOT NULL",
        "cp_incident_not_action": f"""WITH {TIER}, {INCIDENT}, {ACTION}, one AS (SELECT c_custkey, vt_begin ib, vt_end ie FROM incident ORDER BY date_diff('day', vt_begin, vt_end) DESC, o_orderkey LIMIT 1),
          few AS (SELECT unnest([vt_begin, vt_end]) t FROM tier SEMI JOIN one USING (c_custkey) UNION SELECT unnest([vt_begin, vt_end]) FROM incident SEMI JOIN one USING (c_custkey)),
          every AS (SELECT t FROM few UNION SELECT unnest([vt_begin, vt_end]) FROM action SEMI JOIN one USING (c_custkey)),
          ends AS (SELECT t FROM few UNION SELECT min(t) FROM every UNION SELECT max(t) FROM every),
          cp AS (SELECT 'maximal' AS "method", t vt_begin, lead(t) OVER (ORDER BY t) vt_end FROM every UNION ALL SELECT 'selected', t, lead(t) OVER (ORDER BY t) FROM ends)
          SELECT "method", vt_begin, vt_end FROM cp, one WHERE vt_begin >= ib AND vt_end <= ie""",
        "adjacent_equal_average": f"""{_avg_sql("(SELECT c_custkey, vt_begin, vt_end FROM tier WHERE tier = 'gold')")},
          valid AS ({islands("(SELECT c_custkey, vt_begin, vt_end FROM tier WHERE tier = 'gold')", "c_custkey")}),
          parts AS (SELECT greatest(v.vt_begin, i.vt_begin) vt_begin, least(v.vt_end, i.vt_end) vt_end FROM valid v JOIN incident i USING (c_custkey) WHERE v.vt_begin < i.vt_end AND i.vt_begin < v.vt_end),
          q AS (SELECT vt_begin t FROM valid UNION SELECT vt_end FROM valid UNION SELECT vt_begin FROM parts UNION SELECT vt_end FROM parts),
          gap AS (SELECT t, lead(t) OVER (ORDER BY t) e FROM q)
          SELECT (SELECT count(*) FROM gap WHERE e IS NOT NULL AND EXISTS (SELECT 1 FROM valid v WHERE v.vt_begin <= t AND v.vt_end >= e)) n_before, (SELECT count(*) FROM ({line("rows_")})) n_after""",
        "tier_moves": f"""WITH {TIER}, l AS (SELECT *, CASE tier WHEN 'silver' THEN 1 WHEN 'gold' THEN 2 ELSE 3 END lv FROM tier),
          m AS (SELECT *, lag(tier) OVER w AS prev, lv - lag(lv) OVER w AS st FROM l WINDOW w AS (PARTITION BY c_custkey ORDER BY vt_begin))
          SELECT c_custkey, vt_begin, prev AS "before", tier, CASE WHEN st > 0 THEN 'up' ELSE 'down' END AS "move" FROM m WHERE st <> 0""",
        "handoffs": f"WITH {ACTION}, x AS (SELECT *, lead(vt_begin) OVER w nb, lead(l_partkey) OVER w np FROM action WINDOW w AS (PARTITION BY o_orderkey ORDER BY action_no)) SELECT o_orderkey, action_no::INT action_no, l_partkey, np next_part, vt_end AS \"at\" FROM x WHERE nb = vt_end",
        "order_classes": "SELECT TIMESTAMP '1970-01-01' + to_minutes(turn) vt_begin, conv_id, turn, row_number() OVER (PARTITION BY turn ORDER BY conv_id)::INT pos_document, row_number() OVER (PARTITION BY turn ORDER BY \"role\", conv_id)::INT pos_explicit FROM conversations",
    }


__all__ = ["coalesce_values", "oracle_sql", "queries"]
