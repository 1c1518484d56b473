"""The methods against each other, against the definition, and against worked examples."""

import itertools
import threading

import pytest
from pyspark.sql import functions as F

from strata_time import algebra, workloads
from strata_time.functions.periods import B, E, clip_to_window
from strata_time.model.period import Period
from strata_time.operators import joins
from strata_time.operators.coalesce import coalesce_chains, coalesce_timeline, coalesce_values, coalesce_versions
from strata_time.operators.points import fragment, prefix_sums
from strata_time.plans.analyze import METHODS, SlicingUnsupported, Statistics, check_method, choose_method, features, fuse_let, text_size, to_core
from strata_time.plans.parse import ParseError, parse_mode, parse_query
from strata_time.plans.stratum import coalesced, constant_periods, run_current, run_loop, run_sequenced, slice_sequenced
from strata_time.plans.syntax import For, Let, Literal, Path, doc, inline, var
from strata_time.sources import publish


def periods(spark, rows, *keys):
    text = ", ".join(f"({', '.join(map(repr, r))})" for r in rows)
    names = ", ".join([*keys, "b", "e"])
    cast = lambda c: f"timestamp_ntz'2000-01-01' + make_dt_interval({c})"
    return spark.sql(f"SELECT {''.join(k + ', ' for k in keys)}{cast('b')} {B}, {cast('e')} {E} FROM VALUES {text} AS t({names})")


def days(df, *keys):
    n = lambda c: F.expr(f"cast(timestampdiff(DAY, timestamp_ntz'2000-01-01', {c}) as int)")
    return sorted(tuple(r) for r in df.select(*keys, n(B), n(E)).collect())


# -- text and trees ----------------------------------------------------------------------------


def test_modes():
    assert parse_mode("current count(input())")[0] == "current"
    assert parse_mode("validtime [2000-01-01, 2001-01-01] count(input())")[:2] == ("sequenced", ("2000-01-01", "2001-01-01"))
    assert parse_mode("count(input())")[0] == "representational"
    with pytest.raises(ParseError):
        parse_mode("current [2000-01-01, 2001-01-01] 1")
    with pytest.raises(ParseError):
        parse_query("for $x in")


def test_text_and_chain_give_one_tree():
    assert parse_query('document("crm")//customer/incident').body == doc("crm").descend("customer").child("incident")
    assert parse_query('document("s")//user/event[2]').body == doc("s").descend("user").child("event").nth(2)


def test_functions_are_inlined_and_recursion_is_refused():
    q = parse_query('declare function f($c) { count($c/incident) }; for $x in document("crm")//customer return f($x)')
    assert inline(q.body, q.functions) == parse_query('for $x in document("crm")//customer return count($x/incident)').body
    q = parse_query("declare function f($c) { f($c) }; f(1)")
    with pytest.raises(RecursionError):
        inline(q.body, q.functions)


def test_core_form_and_sizes():
    tree = workloads.tree_of("history_gold_avg")
    core = to_core(tree)
    assert all(not isinstance(n, Path) or len(n.steps) <= 1 for n in core.walk())
    size = {m: text_size(tree, m) for m in METHODS}
    assert size["maximal"] == size["selected"] == min(size.values())
    plain = workloads.tree_of("adv_all_children")
    assert text_size(plain, "idiomatic") < text_size(plain, "copying") < text_size(plain, "inplace")


def test_let_that_feeds_a_for_is_fused():
    tree = Let("a", doc("crm").descend("customer"), For("b", var("a"), Literal(1)))
    assert fuse_let(tree) == For("b", doc("crm").descend("customer"), Literal(1))


CAPABILITIES = {
    'document("d")//x/*': {"selected"},
    'document("d")//x/parent::y': {"copying", "idiomatic"},
    'document(concat("a", "b"))//x': {"maximal", "selected"},
    'document("d")//x[2]': set(),
    'document("d")//x[@a = "b"]': set(),
    "node-id(input()//x)": {"copying", "idiomatic"},
}


@pytest.mark.parametrize("text", list(CAPABILITIES))
def test_refusals(text):
    tree = parse_query(text).body
    for m in METHODS:
        if m in CAPABILITIES[text]:
            with pytest.raises(SlicingUnsupported):
                check_method(tree, m)
        else:
            check_method(tree, m)


def test_chooser_follows_the_scenarios():
    pick = lambda name, *s: choose_method(workloads.tree_of(name), Statistics(*s))[0]
    assert pick("adv_uniform_wildcard", 2, 2) == "maximal"
    assert pick("adv_apex", 2000, 2) == "selected"
    assert pick("adv_second_child", 1000, 900, 0.03) == "copying"
    assert pick("adv_second_child_ancestor", 1000, 900, 0.03) == "inplace"
    assert pick("adv_all_children", 1000, 900, 0.03) == "idiomatic"
    assert "wildcard" in features(workloads.tree_of("adv_uniform_wildcard"))


# -- periods -----------------------------------------------------------------------------------


def test_a_period_begins_before_it_ends():
    with pytest.raises(ValueError):
        Period("2000-01-02", "2000-01-02")


def test_worked_constant_periods(spark):
    rows = periods(spark, [(1, 3), (3, 5)])
    assert days(fragment([rows], None, "data")) == [(1, 3), (3, 5)]
    inside = Period("2000-01-03", "2000-01-05")
    assert days(fragment([periods(spark, [(0, 9)])], inside)) == [(2, 4)]


def test_coalescing_modes(spark):
    adjacent = periods(spark, [(5, 1, 3), (5, 3, 4), (5, 6, 7), (4, 4, 6)], "v")
    assert days(coalesce_values(adjacent, ["v"]), "v") == [(4, 4, 6), (5, 1, 4), (5, 6, 7)]
    assert days(coalesce_timeline(adjacent, "v"), "v") == [(4, 4, 6), (5, 1, 4), (5, 6, 7)]
    twice = periods(spark, [("x", 1, 4), ("x", 2, 5), ("x", 4, 6), ("x", 5, 7)], "v")
    assert days(coalesce_values(twice, ["v"]), "v") == [("x", 1, 7)]
    assert days(coalesce_chains(twice, ["v"]), "v") == [("x", 1, 6), ("x", 2, 7)]
    assert days(coalesce_versions(adjacent, ["v"]), "v") == [(4, 4, 6), (5, 1, 4), (5, 6, 7)]


def test_time_line_is_coalesced_across_months(spark):
    rows = periods(spark, [(1, k, k + 1) for k in range(10, 100)] + [(2, 100, 130), (1, 130, 140)], "v")
    assert days(coalesce_timeline(rows, "v"), "v") == [(1, 10, 100), (1, 130, 140), (2, 100, 130)]


def test_prefix_sums_across_months(spark):
    rows = periods(spark, [(k, k + 45) for k in range(0, 200, 13)])
    d = rows.select(F.col(B).alias("t"), F.lit(1).alias("n")).unionByName(rows.select(F.col(E).alias("t"), F.lit(-1).alias("n"))).groupBy("t").agg(F.sum("n").alias("n"))
    got = {x[1]: x[0] for x in days(prefix_sums(d, ["n"]), "n")}
    spans = [(k, k + 45) for k in range(0, 200, 13)]
    assert got and all(n == sum(b <= at < e for b, e in spans) for at, n in got.items())


# -- methods -----------------------------------------------------------------------------------

WINDOW = Period("1997-03-01", "1997-03-08")


def test_methods_equal_the_definition(spark, sf):
    """Each method against one snapshot query a constant period."""
    cat = publish.open_catalog(spark, sf)
    tree = workloads.tree_of("history_gold_avg")
    want = sorted(map(tuple, coalesce_timeline(run_loop(tree, cat, WINDOW).where("val is not null"), "val").collect()))
    assert want
    for m in (*METHODS, "unfold"):
        assert sorted(map(tuple, coalesced(slice_sequenced(tree, cat, WINDOW, m)).select("val", B, E).select(B, E, "val").collect())) == want, m


def test_slices_of_the_answer_are_current_answers(spark, sf):
    cat = publish.open_catalog(spark, sf)
    tree = workloads.tree_of("history_gold_avg")
    answer = run_sequenced(tree, cat, WINDOW, "inplace").persist()
    for t in ("1997-03-01", "1997-03-04 12:00:00", "1997-03-07"):
        now = run_current(tree, cat, t).first().val
        then = answer.where((F.col(B) <= F.lit(t).cast("timestamp_ntz")) & (F.col(E) > F.lit(t).cast("timestamp_ntz"))).first()
        assert (then and then.val) == now


def test_fewer_names_give_fewer_periods(spark, sf):
    cat = publish.open_catalog(spark, sf)
    tree = workloads.tree_of("adv_apex")
    assert constant_periods(tree, cat, None, "selected").count() == 1
    assert constant_periods(tree, cat, None, "maximal").count() > 100
    assert constant_periods(workloads.tree_of("adv_uniform_wildcard"), cat, None, "maximal").count() == 1


def test_hand_traced_fixture(spark):
    cat = workloads.fixture_catalog(spark)
    every = parse_query(workloads.ALL).body
    assert slice_sequenced(every, cat, None, "maximal").rows.count() == 5
    assert slice_sequenced(every, cat, None, "selected").rows.count() == 3
    for m in METHODS:
        got = sorted((str(r[B])[:10], str(r[E])[:10], r.val) for r in run_sequenced(every, cat, None, m).collect())
        assert got == [("2001-09-19", "2002-04-11", 0.0), ("2002-04-11", "2002-04-29", 1.0), ("2002-04-29", "2003-09-19", 0.0)], m


QUERIES = ["adv_second_child__s1", "adv_second_child__s3", "adv_second_child_ancestor__s4", "adv_all_children__s5", "computed_doc_name__s5", "user_function__s2", "tt_history__s4", "ever_gold_avg", "seq_anti", "seq_rollup", "path_parent__s4", "quant_some__s3"]


@pytest.mark.parametrize("name", QUERIES)
def test_queries_match_sql(spark, sf, duck, name):
    got = (workloads.queries() | algebra.queries())[name](spark, sf)
    want = duck.sql((workloads.oracle_sql() | algebra.oracle_sql())[name])
    columns = sorted(got.columns)
    assert sorted(want.columns) == columns
    order = [want.columns.index(c) for c in columns]
    assert sorted(map(repr, (tuple(r[c] for c in columns) for r in got.collect()))) == sorted(map(repr, (tuple(r[i] for i in order) for r in want.fetchall())))


def test_no_pairwise_joins_in_plans(spark, sf):
    for name in ("history_gold_avg__s4", "history_gold_avg__x1", "seq_join_inner", "asof_join"):
        plan = (workloads.queries() | algebra.queries())[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan


def test_whole_slices_are_held_as_runs(spark, sf):
    """What stays the same over many constant periods is one row until it is asked for period by period."""
    cat = publish.open_catalog(spark, sf)
    for method in ("maximal", "selected"):
        run = slice_sequenced(workloads.tree_of("adv_all_children"), cat, workloads.EVENT_WINDOW, method)
        stored = clip_to_window(cat.document("siblings").tables["event"], workloads.EVENT_WINDOW)
        assert run.runs.count() == stored.count()
        spans = run.runs.select("i_node", "i_value", F.explode(F.array(B, E)).alias("t"))
        assert run.rows.count() > 10 * run.runs.count()
        assert run.rows.groupBy("i_node", "i_value").agg(F.min(B).alias("b"), F.max(E).alias("e")).exceptAll(spans.groupBy("i_node", "i_value").agg(F.min("t"), F.max("t"))).count() == 0


def test_a_long_side_is_not_broadcast(spark, sf, monkeypatch):
    join = lambda: algebra.queries()["seq_join_broadcast"](spark, sf)
    want = sorted(map(repr, join().collect()))
    monkeypatch.setattr(joins, "MOST_BROADCAST", 100)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = join()._jdf.queryExecution().optimizedPlan().toString()
        assert "broadcast" not in plan and "shuffle_hash" in plan
        assert sorted(map(repr, join().collect())) == want
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_a_name_that_only_gives_points_is_not_kept(spark, sf):
    """Actions cut the periods of whole slices, but no step reads them: none of their columns is cached."""
    cat = publish.open_catalog(spark, sf)
    constant_periods(workloads.tree_of("history_gold_avg"), cat, None, "maximal")
    crm = cat.document("crm")
    assert not crm.tables.once("action").is_cached
    assert crm.tables.once("incident").is_cached and crm.tables.once("tier").is_cached


def test_the_ledger_evaluates_methods_side_by_side(spark, sf, monkeypatch):
    """Two evaluations are under way at a time, and the sizes are those of the rows taken apart."""
    both, calls, runs = threading.Barrier(2, timeout=60), itertools.count(), []

    def meeting(*args):
        if next(calls) < 2:
            both.wait()
        runs.append(((args[3], args[2] is None), run := slice_sequenced(*args)))
        return run

    monkeypatch.setattr(workloads, "slice_sequenced", meeting)
    try:
        got = {(r["workload"], r["method"], r["measure"]): r["value"] for r in workloads.cost_ledger(spark, sf).collect()}
        assert len(got) == 54
        for (method, apex), run in runs:
            name = "adv_apex" if apex else "history_gold_avg_window"
            if (method, apex) in (("maximal", True), ("maximal", False), ("inplace", True)):
                assert got[name, method, "K9 rows before coalescing"] == run.rows.count()
        for name in ("adv_apex", "history_gold_avg_window"):
            assert len({v for (n, _, m), v in got.items() if n == name and m == "K9 rows after coalescing"}) == 1
    finally:
        spark.catalog.clearCache()
