"""Forms of the query language beyond paths and single aggregates, by every method, with one SQL each."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strata_time.functions.periods import B, E
from strata_time.operators.coalesce import coalesce_values
from strata_time.plans.parse import parse_query
from strata_time.plans.stratum import run_sequenced, slice_sequenced
from strata_time.sources import publish
from strata_time.workloads import _SECOND, ACTION, CRM_WINDOW, EVENT_WINDOW, EVENTS, INCIDENT, SHORT, TIER, islands, line

GOLD, PLATINUM = 'document("crm")//customer[@tier = "gold"]', 'document("crm")//customer[@tier = "platinum"]'
#: name -> text, and the same value over the counters of open rows: g gold, p platinum, s silver
#: customers, i incidents, a actions, o gold customers with an open incident.
VALUES = {
    "expr_arithmetic": ('count(document("crm")//incident) - 2 * count(document("crm")//action)', "i - 2 * a"),
    "expr_comparison": (f"count({GOLD}) > count({PLATINUM})", "(g > p)::INT"),
    "expr_conditional": (f"if (count({GOLD}) > count({PLATINUM})) then count({GOLD}) else count({PLATINUM})", "greatest(g, p)"),
    "expr_logical": (f"count({GOLD}) > count({PLATINUM}) and not(count({PLATINUM}) > 5) or empty({GOLD})", "(g > p AND NOT p > 5 OR g = 0)::INT"),
    "expr_some": ('some $c in document("crm")//customer satisfies $c/@tier = "platinum"', "(p > 0)::INT"),
    "expr_sequence": (f"count(({GOLD}, {PLATINUM}))", "g + p"),
    "expr_distinct_values": ('count(distinct-values(document("crm")//customer/@tier))', "(g > 0)::INT + (p > 0)::INT + (s > 0)::INT"),
    "let_count": (f'let $g := {GOLD} return count($g) * 2 + count(document("crm")//action)', "2 * g + a"),
    "let_loop": (f"avg(let $g := {GOLD} return for $c in $g return if (exists($c/incident)) then 1 else 0)", "CASE WHEN g > 0 THEN o / g END"),
    "let_share": (f'let $g := {GOLD} return avg(for $c in document("crm")//customer[@tier = "platinum"] return count($g))', "CASE WHEN p > 0 THEN g END"),
    "expr_document_in_loop": (f'avg(for $c in {GOLD} return count(document("crm")//action) - 1)', "CASE WHEN g > 0 THEN a - 1 END"),
    "expr_nested_loops": (f"count(for $c in {GOLD} return for $d in {PLATINUM} return 1)", "g * p"),
    "expr_typeswitch": ('sum(for $x in document("crm")//customer//* return typeswitch ($x) case element(incident) return 1 case element(action) return 3 default return 100)', "i + 3 * a"),
    "expr_set_operations": (f"count(({GOLD} union {PLATINUM}) except {PLATINUM}) + 2 * count({GOLD} intersect {GOLD}) + count({GOLD} intersect {PLATINUM})", "3 * g"),
    "expr_conditional_in_loop": (f"avg(for $c in {GOLD} return if (exists($c/incident)) then 1 else 0)", "CASE WHEN g > 0 THEN o / g END"),
}


#: Forms registered for every method that mentions names; set operations compare identities, which copies lose.
FULL = ("expr_arithmetic", "expr_some", "expr_sequence", "expr_distinct_values", "let_count", "let_loop", "let_share", "expr_document_in_loop", "expr_nested_loops")
MOST = f"max(for $c in {GOLD} return count($c/incident))"


def _most_sql() -> str:
    """The most open incidents of a gold customer: a count for each customer, then the greatest between all points."""
    w0, w1 = f"TIMESTAMP '{CRM_WINDOW.begin}'", f"TIMESTAMP '{CRM_WINDOW.end}'"
    return f"""WITH {TIER}, {INCIDENT}, gold AS (SELECT c_custkey, greatest(vt_begin, {w0}) b, least(vt_end, {w1}) e FROM tier WHERE tier = 'gold' AND vt_begin < {w1} AND vt_end > {w0}),
      inc AS (SELECT c_custkey, greatest(i.vt_begin, b) b, least(i.vt_end, e) e FROM incident i JOIN gold USING (c_custkey) WHERE i.vt_begin < e AND i.vt_end > b),
      d AS (SELECT c_custkey, t, sum(n) n, sum(g) g FROM (SELECT c_custkey, b t, 0 n, 1 g FROM gold UNION ALL SELECT c_custkey, e, 0, -1 FROM gold UNION ALL SELECT c_custkey, b, 1, 0 FROM inc UNION ALL SELECT c_custkey, e, -1, 0 FROM inc) GROUP BY ALL),
      c AS (SELECT c_custkey, t b, lead(t) OVER w e, sum(n) OVER w n, sum(g) OVER w g FROM d WINDOW w AS (PARTITION BY c_custkey ORDER BY t)),
      p AS (SELECT t b, lead(t) OVER (ORDER BY t) e FROM (SELECT DISTINCT t FROM d)),
      rows_ AS (SELECT p.b vt_begin, p.e vt_end, max(n)::DOUBLE val FROM p JOIN c ON c.b <= p.b AND c.e >= p.e WHERE g > 0 GROUP BY ALL) {line("rows_")}"""


def _timeline(value: str) -> str:
    w0, w1 = f"TIMESTAMP '{CRM_WINDOW.begin}'", f"TIMESTAMP '{CRM_WINDOW.end}'"
    kinds = "gpsiao"
    marks = lambda sign: ", ".join(f"{sign}(k = '{k}')::INT {k}" for k in kinds)
    return f"""WITH {TIER}, {INCIDENT}, {ACTION}, cover AS ({islands("(SELECT c_custkey, vt_begin, vt_end FROM incident)", "c_custkey")}),
      r AS (SELECT left(tier, 1) k, vt_begin, vt_end FROM tier UNION ALL SELECT 'i', vt_begin, vt_end FROM incident UNION ALL SELECT 'a', vt_begin, vt_end FROM action
        UNION ALL SELECT 'o', greatest(t.vt_begin, c.vt_begin), least(t.vt_end, c.vt_end) FROM tier t JOIN cover c USING (c_custkey) WHERE tier = 'gold' AND t.vt_begin < c.vt_end AND c.vt_begin < t.vt_end),
      c AS (SELECT k, greatest(vt_begin, {w0}) b, least(vt_end, {w1}) e FROM r WHERE vt_begin < {w1} AND vt_end > {w0}),
      d AS (SELECT t, {", ".join(f"sum({k}) {k}" for k in kinds)} FROM (SELECT b t, {marks("")} FROM c UNION ALL SELECT e, {marks("-")} FROM c UNION ALL SELECT unnest([{w0}, {w1}]), 0, 0, 0, 0, 0, 0) GROUP BY t),
      x AS (SELECT t vt_begin, lead(t) OVER w vt_end, {", ".join(f"sum({k}) OVER w {k}" for k in kinds)} FROM d WINDOW w AS (ORDER BY t)),
      rows_ AS (SELECT * FROM (SELECT vt_begin, vt_end, ({value})::DOUBLE val FROM x WHERE vt_end IS NOT NULL) WHERE val IS NOT NULL) {line("rows_")}"""


def valued(text: str, method: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = run_sequenced(parse_query(text).body, publish.open_catalog(spark, sf_dir), CRM_WINDOW, SHORT[method])
        return out.select(B, E, F.round(F.col("val").cast("double"), 6).alias("val"))

    return run


# -- axes --------------------------------------------------------------------------------------

_V = _SECOND[: _SECOND.index("p AS (SELECT user_id")].rstrip().rstrip(",")
#: name -> text, methods, SQL of node_id and period.
AXES = {
    "axis_ancestor_b": ('document("siblings")//user/event[2][ancestor::b]', "s1 s2 s4", _SECOND + islands("(SELECT node_id, vt_begin, vt_end FROM named WHERE nth = 2 AND node_id LIKE 'b:%')", "node_id")),
    "axis_ancestor_any": (
        'document("siblings")//event/ancestor::*', "s1 s4",
        _V + ", top AS (SELECT CASE WHEN user_id % 2 = 0 THEN 'a:0' ELSE 'b:0' END w, user_id, vt_begin, vt_end FROM v) "
        + islands("(SELECT w AS node_id, vt_begin, vt_end FROM top UNION ALL SELECT w || '/u:' || user_id, vt_begin, vt_end FROM top)", "node_id"),
    ),
    "axis_child_of_shared_top": (
        'document("siblings")//a/user/event', "s1 s2 s3 s4 s5",
        _V + " " + islands("(SELECT 'a:0/u:' || user_id || '/e:' || event_type AS node_id, vt_begin, vt_end FROM v WHERE user_id % 2 = 0)", "node_id"),
    ),
    "axis_following_sibling": ('document("siblings")//user/event[2]/following-sibling::event', "s1 s2 s4", _SECOND + islands("(SELECT node_id, vt_begin, vt_end FROM named WHERE nth > 2)", "node_id")),
    "axis_preceding_sibling": (
        'document("siblings")//user/event[2]/preceding-sibling::event', "s1 s2 s4",
        _SECOND + islands("(SELECT n.node_id, n.vt_begin, n.vt_end FROM named n JOIN named m ON n.nth = 1 AND m.nth = 2 AND n.vt_begin = m.vt_begin AND split_part(n.node_id, '/e:', 1) = split_part(m.node_id, '/e:', 1))", "node_id"),
    ),
    "axis_no_such_name": ('document("siblings")//user/nothing', "s1 s2 s3 s4 s5", "SELECT '' AS node_id, TIMESTAMP '2000-01-01' vt_begin, TIMESTAMP '2000-01-01' vt_end WHERE false"),
}


def walked(text: str, method: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = slice_sequenced(parse_query(text).body, publish.open_catalog(spark, sf_dir), EVENT_WINDOW, SHORT[method]).runs
        return coalesce_values(out.select(F.col("i_node").alias("node_id"), B, E), ["node_id"])

    return run


# -- registry ----------------------------------------------------------------------------------


def _methods(name: str) -> tuple[str, ...]:
    """All legal methods but the first for the shorter forms, two for those with several branches."""
    if name == "expr_typeswitch":
        return ("s1", "s3", "s4", "s5")
    return ("s2", "s3", "s4", "s5") if name in FULL else ("s2", "s4")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = {f"{n}__{m}": valued(text, m) for n, (text, _) in VALUES.items() for m in _methods(n)}
    found |= {f"expr_max_in_loop__{m}": valued(MOST, m) for m in ("s2", "s3", "s4", "s5")}
    return found | {f"{n}__{m}": walked(text, m) for n, (text, ms, _) in AXES.items() for m in ms.split()}


def oracle_sql() -> dict[str, str]:
    found = {f"{n}__{m}": _timeline(value) for n, (_, value) in VALUES.items() for m in _methods(n)}
    found |= dict.fromkeys((f"expr_max_in_loop__{m}" for m in ("s2", "s3", "s4", "s5")), _most_sql())
    return found | {f"{n}__{m}": sql for n, (_, ms, sql) in AXES.items() for m in ms.split()}


__all__ = ["EVENTS", "oracle_sql", "queries"]
