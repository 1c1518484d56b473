"""let, set operations, typeswitch and documents inside loops."""

import threading
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from strata_time import expressions
from strata_time.functions.periods import B, E
from strata_time.plans.analyze import SlicingUnsupported, check_method
from strata_time.plans.evaluate import Evaluator, Frame
from strata_time.plans.parse import ParseError, parse_query
from strata_time.plans.stratum import run_sequenced, slice_sequenced
from strata_time.plans.syntax import SetOp, Typeswitch, free_variables
from strata_time.sources import publish
from strata_time.sources.catalog import Document, node
from strata_time.workloads import CRM_WINDOW

QUICK = ("let_count__s4", "let_share__s3", "expr_nested_loops__s4", "expr_typeswitch__s5", "expr_max_in_loop__s4")


@pytest.mark.parametrize("name", QUICK)
def test_against_sql(spark, sf, duck, name):
    got = expressions.queries()[name](spark, sf)
    want = duck.execute(f"SELECT {', '.join(got.columns)} FROM ({expressions.oracle_sql()[name]})").fetchall()
    assert sorted(map(tuple, got.collect())) == sorted(want) and want


def test_grammar():
    tree = parse_query('document("crm")//customer union document("crm")//incident except document("crm")//action').body
    assert isinstance(tree, SetOp) and tree.op == "union" and tree.right.op == "except"
    tree = parse_query('for $x in document("crm")//* return typeswitch ($x) case element(incident) return 1 default return 2').body.result
    assert isinstance(tree, Typeswitch) and [c.name for c in tree.cases] == ["incident"]
    with pytest.raises(ParseError):
        parse_query("typeswitch ($x) case element(incident) return 1")


def test_free_variables():
    tree = parse_query("let $a := $b/x return for $c in $a return count($c/y) + count($d)").body
    assert free_variables(tree) == {"b", "d"}


@pytest.mark.parametrize("method", ["copying", "idiomatic"])
def test_set_operations_need_identity(method):
    with pytest.raises(SlicingUnsupported):
        check_method(parse_query('document("crm")//customer union document("crm")//incident').body, method)


@pytest.mark.parametrize("method", ["copying", "inplace"])
def test_a_bound_sequence_is_constant_in_each_piece(spark, sf, method):
    cat = publish.open_catalog(spark, sf)
    tree = parse_query('let $g := document("crm")//customer[@tier = "gold"] return count($g)').body
    ev = slice_sequenced(tree, cat, CRM_WINDOW, method).evaluator
    assert ev.counts["let cuts"] == 1
    frame = ev.bound(tree, Frame(None))
    items, keys = frame.seqs["g"]
    assert keys == ["let0_g"] == frame.keys
    both = items.df.select("let0_g", F.col(B).alias("b"), F.col(E).alias("e")).join(frame.df, "let0_g")
    assert both.where((F.col(B) != F.col("b")) | (F.col(E) != F.col("e"))).count() == 0
    assert frame.df.where(f"{B} >= {E}").count() == 0


def test_nested_lets_inside_a_loop(spark, sf):
    cat = publish.open_catalog(spark, sf)
    gold = 'document("crm")//customer[@tier = "gold"]'
    nested = f"avg(for $c in {gold} return let $i := $c/incident return let $a := $i/action return count($i) + count($a))"
    plain = f"avg(for $c in {gold} return count($c/incident) + count($c/incident/action))"
    rows = lambda text, m: sorted(map(tuple, run_sequenced(parse_query(text).body, cat, CRM_WINDOW, m).select(B, E, F.round("val", 6)).collect()))
    want = rows(plain, "selected")
    assert want and rows(nested, "inplace") == want


def test_a_test_on_a_loop_variable_in_another_document_is_refused(spark, sf):
    cat = publish.open_catalog(spark, sf)
    tree = parse_query('for $c in document("crm")//customer return typeswitch ($d) case element(a) return 1 default return 2').body
    with pytest.raises(SlicingUnsupported):
        run_sequenced(tree, cat, CRM_WINDOW, "inplace")


@pytest.mark.parametrize("method", ["s3", "s4", "s5"])
def test_names_that_do_not_exist_are_looked_for(spark, sf, method):
    """The children are read to find that none has the name; an attribute of that name is no child either."""
    frame = expressions.queries()[f"axis_no_such_name__{method}"](spark, sf)
    assert "events.parquet" in frame._jdf.queryExecution().executedPlan().toString()
    assert frame.count() == 0
    hidden = parse_query('document("crm")//customer/tier').body
    assert run_sequenced(hidden, publish.open_catalog(spark, sf), CRM_WINDOW, expressions.SHORT[method]).count() == 0


def _crowd(cat):
    """200,000 gold customers and as many platinum ones, all at once: 40,000,000,000 pairs."""
    key = F.col("id")
    who = cat.spark.range(400_000).select("id", F.when(key < 200_000, "gold").otherwise("platinum").alias("tier"), F.expr("timestamp_ntz'1997-04-01'").alias(B), F.expr("timestamp_ntz'1997-04-11'").alias(E))
    tables = {"customer": node(who, "customer", key, key, pos=key, timed=False), "tier": node(who, "tier", key, F.lit(0), F.concat(F.lit("c:"), key.cast("string")), "attr", F.col("tier"))}
    return Document("crm", tables, {"": ("customer",), "customer": ("tier",)}, ("tier",), ("tier",))


def test_nested_loops_do_not_write_out_their_pairs(spark, sf):
    cat = publish.open_catalog(spark, sf)
    cat.register("crm", _crowd)
    late = threading.Timer(120, spark.sparkContext.cancelAllJobs)
    late.start()
    try:
        got = run_sequenced(parse_query(expressions.VALUES["expr_nested_loops"][0]).body, cat, CRM_WINDOW, "selected").orderBy(B).collect()
    finally:
        late.cancel()
    assert [r.val for r in got] == [0, 200_000**2, 0]


@pytest.mark.parametrize(
    "text",
    [
        "avg(for $c in {g} return for $d in {p} return for $i in $c/incident return 2) + sum(for $c in {g} return for $d in {p} return count($c/incident) * count($d/incident))",
        "avg(for $c in {g} return sum(for $i in $c/incident return for $d in {p} return count($d/incident)))",
    ],
)
def test_nested_loops_against_their_pairs(spark, sf, monkeypatch, text):
    """Values that need one side, both sides, and a loop around: as when all pairs are written out."""
    tree = parse_query(text.format(g=expressions.GOLD, p=expressions.PLATINUM)).body
    rows = lambda: sorted(map(tuple, run_sequenced(tree, publish.open_catalog(spark, sf), CRM_WINDOW, "inplace").select(B, E, F.round("val", 6)).collect()))
    got, bind = rows(), Evaluator.bind
    monkeypatch.setattr(Evaluator, "bind", lambda self, f, frame: replace(bind(self, f, frame), sides=[]))
    assert got and got == rows()
