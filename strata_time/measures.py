"""What the slicing methods cost and whether they agree, as queries over the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from strata_time import workloads
from strata_time.functions.periods import B, E
from strata_time.operators.coalesce import coalesce_sequences, coalesce_values
from strata_time.operators.points import ordinals, periods_per_tree, settled, slice_per_tree
from strata_time.plans.evaluate import Evaluator, Frame
from strata_time.plans.parse import parse_query
from strata_time.plans.stratum import chosen_method, coalesced, constant_periods, mentioned_names, run_current, run_ordered, run_sequenced, slice_sequenced
from strata_time.sources import publish
from strata_time.sources.catalog import Catalog, Document
from strata_time.workloads import ACTION, CRM_WINDOW, INCIDENT, SHORT, TIER, WINDOWS, tree_of

COUNTED = ("history_gold_avg", "adv_uniform_wildcard", "adv_apex")
CHOSEN = ("history_gold_avg", "history_gold_avg_window", "adv_uniform_wildcard", "adv_apex", "adv_second_child", "adv_second_child_ancestor", "adv_all_children", "computed_doc_name")
AGREEING = ("history_gold_avg_window", "adv_all_children", "adv_second_child")
PRUNED = ("1998-01-05", "1998-01-07")
INSTANTS = ("1997-03-01", "1997-08-15 12:00:00", "1998-02-28 23:59:59")


# -- periods and volumes -----------------------------------------------------------------------


def k10_fragmentation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Constant periods of whole documents, of the names mentioned, and days, for three workloads."""
    cat = publish.open_catalog(spark, sf_dir)
    out = None
    for name in COUNTED:
        tree = tree_of(name)
        every = settled(constant_periods(tree, cat, None, "maximal"))
        days = F.datediff(F.max(E).cast("date"), F.min(B).cast("date")).cast("long")
        # The wildcard mentions all names, so that the selected names are all.
        few = every if "wildcard" in name else constant_periods(tree, cat, None, "selected")
        row = every.agg(F.count("*").alias("n_maximal"), days.alias("n_days")).join(F.broadcast(few.agg(F.count("*").alias("n_selected"))))  # one row each
        row = row.select(F.lit(name).alias("workload"), "n_maximal", "n_selected", "n_days", F.round(F.col("n_maximal") / F.col("n_selected"), 6).alias("factor"))
        out = row if out is None else out.unionByName(row)
    return out


def k3_sliced_volume(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that slicing makes of each name for the flagship, whole or selected, and whether the query wants them."""
    cat, tree = publish.open_catalog(spark, sf_dir), tree_of("history_gold_avg")
    doc = cat.document("crm")
    wanted = mentioned_names(tree, doc)
    out = None
    for method in ("maximal", "selected"):
        cp = settled(constant_periods(tree, cat, None, method))
        for n in doc.stamped if method == "maximal" else wanted:
            sliced = ordinals(doc.tables[n].select(B, E), cp).agg(F.count("*").alias("n_rows"), F.sum(F.col("oe") - F.col("ob") + 1).alias("n_slices"))
            row = sliced.select(F.lit(method).alias("method"), F.lit(n).alias("name"), F.lit(n in wanted).alias("wanted"), "n_rows", "n_slices")
            out = row if out is None else out.unionByName(row)
    return out


def k1_per_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Constant periods of each customer's tree on its own."""
    doc = publish.open_catalog(spark, sf_dir).document("crm")
    return periods_per_tree([doc.tables[n] for n in doc.stamped]).groupBy("tree_key").agg(F.count("*").alias("n_periods"))


def open_incidents__x2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Open incidents of each customer over time, sliced tree by tree."""
    incident = publish.open_catalog(spark, sf_dir).document("crm").tables["incident"].select("tree_key", "node_id", B, E)
    counted = slice_per_tree(incident, periods_per_tree([incident])).groupBy("tree_key", B, E).agg(F.count("*").alias("n"))
    return coalesce_values(counted, ["tree_key", "n"])


# -- agreement ---------------------------------------------------------------------------------


def q1_agreement(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows in which a method's coalesced answer differs from that of in-place slicing, either way."""
    cat = publish.open_catalog(spark, sf_dir)
    out = None
    for name in AGREEING:
        made = {}
        for short in workloads.METHODS[name].split():
            if short == "b1":
                continue
            run = slice_sequenced(tree_of(name), cat, WINDOWS[name], SHORT[short])
            done = coalesced(run)
            made[short] = settled(done.withColumn("val", F.round("val", 9)) if run.single else done.select("i_node", "i_value", B, E))
        for short in sorted(set(made) - {"s4"}):
            both = made[short].withColumn("side", F.lit(1)).unionByName(made["s4"].withColumn("side", F.lit(-1)))
            differing = both.groupBy(*made["s4"].columns).agg(F.sum("side").alias("d")).agg(F.coalesce(F.sum(F.abs("d")), F.lit(0)).alias("n_differing"))
            row = differing.select(F.lit(name).alias("workload"), F.lit(short).alias("method"), "n_differing")
            out = row if out is None else out.unionByName(row)
    return out


def q2_reducibility(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The history at an instant against the plain query on that instant's snapshot."""
    cat, tree = publish.open_catalog(spark, sf_dir), tree_of("history_gold_avg_window")
    line = settled(run_sequenced(tree, cat, CRM_WINDOW, "selected"))
    out = None
    for at in INSTANTS:
        t = F.lit(at).cast("timestamp_ntz")
        then = line.where((F.col(B) <= t) & (F.col(E) > t)).select(F.round("val", 9).alias("val"), F.lit(1).alias("side"))
        now = run_current(tree, cat, at).select(F.round("val", 9).alias("val"), F.lit(-1).alias("side"))
        row = then.unionByName(now).groupBy("val").agg(F.sum("side").alias("d")).agg(F.coalesce(F.sum(F.abs("d")), F.lit(0)).alias("n_differing"))
        row = row.select(t.alias("at"), "n_differing")
        out = row if out is None else out.unionByName(row)
    return out


TURNS = 'document("dialogue")//conversation/turn'


def ordered_turns(order: str) -> Callable[[SparkSession, str], DataFrame]:
    """Turns in document order, or by an explicit sort, within each constant period of the answer."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        by = ("i_value",) if order == "explicit" else ()
        rows = run_ordered(parse_query(TURNS).body, publish.open_catalog(spark, sf_dir), None, order, by)
        return rows.select(B, E, F.col("i_tree").alias("conv_id"), F.col("i_pos").alias("turn"), F.col("i_value").alias("value"))

    return run


def q4_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Items of the ordered answer whose place in their period differs from that in the document's snapshot."""
    cat = publish.open_catalog(spark, sf_dir)
    rows = run_ordered(parse_query(TURNS).body, cat)
    mine = rows.select(B, "i_node", F.row_number().over(Window.partitionBy(B).orderBy("i_tree", "i_parent", "i_pos", "i_node")).alias("mine"))
    turns = publish.dialogue_turn(cat)
    node_id = F.concat(F.lit("c:"), F.col("conv_id").cast("string"), F.lit("/t:"), F.col("turn").cast("string"))
    stored = turns.select(B, node_id.alias("i_node"), F.row_number().over(Window.partitionBy(B).orderBy("conv_id", "turn")).alias("stored"))
    both = mine.join(stored, [B, "i_node"], "full")
    return both.agg(F.count("*").alias("n_items"), F.count_if(~F.col("mine").eqNullSafe(F.col("stored"))).alias("n_differing"))


def incident_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each customer's open incidents, as one sequence over time: equal neighbours merge."""
    incident = publish.open_catalog(spark, sf_dir).document("crm").tables["incident"].select("tree_key", "pos", B, E)
    merged = coalesce_sequences(slice_per_tree(incident, periods_per_tree([incident])), ["tree_key"], ["pos"], "pos")
    return merged.select("tree_key", F.array_join(F.transform("items", lambda x: x.cast("string")), " ").alias("items"), B, E)


# -- choice, run-time names, copies ------------------------------------------------------------


def auto_choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The method that the rules choose for each workload."""
    cat = publish.open_catalog(spark, sf_dir)
    rows = [(n, chosen_method(parse_query(workloads.TEXT[n]).body, cat, WINDOWS.get(n))[0]) for n in CHOSEN]
    return spark.createDataFrame(rows, "workload string, method string")


def automatic(name: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = run_sequenced(tree_of(name), publish.open_catalog(spark, sf_dir), WINDOWS.get(name), "auto")
        if "i_node" in out.columns:
            return out.select(F.col("i_node").alias("node_id"), F.col("i_value").alias("value"), B, E)
        return out.select(B, E, F.round("val", 6).alias("val"))

    return run


def computed_doc_names(method: str) -> Callable[[SparkSession, str], DataFrame]:
    """Orders of the documents whose names a table gives at run time: regions that begin with A."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        cat = publish.open_catalog(spark, sf_dir)
        names = cat.table("region").where("r_name like 'A%'").select(F.concat(F.lit("region_"), "r_name").alias("doc_name"), F.concat(F.lit("r:"), F.col("r_regionkey").cast("string")).alias("top"))
        cat.register("by_name", lambda c: publish.documents_by_name(c, names))
        out = run_sequenced(parse_query('document("by_name")//customer/order').body, cat, None, SHORT[method])
        return out.withColumn("top", F.substring_index("i_node", "/", 1)).join(names, "top").select("doc_name", F.col("i_node").alias("node_id"), B, E)

    return run


def prune_a_b_c(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers without stamps above tiers and incidents, on two days: the pruned copies, and the stored trees beside a period."""
    whole = publish.open_catalog(spark, sf_dir).document("crm")
    cat = Catalog(spark, sf_dir)
    cat.register("crm", lambda _: Document("crm", {n: whole.tables[n] for n in ("customer", "tier", "incident")}, {"": ("customer",), "customer": ("tier", "incident")}, ("tier", "incident"), ("tier",)))
    domain = settled(spark.range(1).select(F.lit(PRUNED[0]).cast("timestamp_ntz").alias("lo"), F.lit(PRUNED[1]).cast("timestamp_ntz").alias("hi")))
    tree = parse_query('document("crm")//customer').body
    copy = Evaluator(cat, domain=domain, copying=True).items(tree, Frame(None)).df
    inside = copy.select(F.explode("i_sub").alias("s")).select(F.lit("copy").alias("item"), F.col("s.name").alias("name"), F.col("s.node_id").alias("node_id"), F.col("s.b").alias(B), F.col("s.e").alias(E))
    item = copy.select(F.lit("copy").alias("item"), F.col("i_name").alias("name"), F.col("i_node").alias("node_id"), B, E)
    period = Evaluator(cat, domain=domain).items(tree, Frame(None)).df.select(F.lit("reference").alias("item"), F.col("i_name").alias("name"), F.col("i_node").alias("node_id"), B, E)
    stored = cat.document("crm").nodes(["tier", "incident"]).select(F.lit("reference").alias("item"), "name", "node_id", B, E)
    return item.unionByName(inside).unionByName(period).unionByName(stored)


# -- registry ----------------------------------------------------------------------------------


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "k10_fragmentation": k10_fragmentation,
        "k3_sliced_volume": k3_sliced_volume,
        "k1_per_tree": k1_per_tree,
        "open_incidents__x2": open_incidents__x2,
        "q1_agreement": q1_agreement,
        "q2_reducibility": q2_reducibility,
        "ordered_turns__document": ordered_turns("document"),
        "ordered_turns__explicit": ordered_turns("explicit"),
        "ordered_turns__any": ordered_turns("any"),
        "q4_order": q4_order,
        "incident_sequences": incident_sequences,
        "auto_choice": auto_choice,
        "history_gold_avg_window__auto": automatic("history_gold_avg_window"),
        "adv_apex__auto": automatic("adv_apex"),
        "computed_doc_names__s4": computed_doc_names("s4"),
        "computed_doc_names__s5": computed_doc_names("s5"),
        "prune_a_b_c": prune_a_b_c,
    }


def oracle_sql() -> dict[str, str]:
    base = workloads.oracle_sql()
    ends = lambda *names: " UNION ".join(f"SELECT {c} t FROM {n}" for n in names for c in (B, E))
    volume = lambda n, p: f"(SELECT count(*) n_rows, sum(pe.i - pb.i) n_slices FROM {n} x JOIN {p} pb ON pb.t = x.vt_begin JOIN {p} pe ON pe.t = x.vt_end)"
    turns = "SELECT TIMESTAMP '1970-01-01' + to_minutes(turn) vt_begin, TIMESTAMP '1970-01-01' + to_minutes(turn + 1) vt_end, conv_id, turn, turn::VARCHAR AS value FROM conversations"
    agree = [(n, m) for n in AGREEING for m in workloads.METHODS[n].split() if m not in ("s4", "b1")]
    return {
        "k10_fragmentation": f"""WITH {TIER}, {INCIDENT}, {ACTION}, every AS ({ends("tier", "incident", "action")}), hull AS (SELECT min(t) t FROM every UNION SELECT max(t) FROM every),
          few AS ({ends("tier", "incident")} UNION SELECT t FROM hull),
          o AS (SELECT o_orderdate t FROM orders UNION SELECT o_orderdate + INTERVAL 1 DAY FROM orders UNION SELECT TIMESTAMP '1995-01-01' UNION SELECT TIMESTAMP '2003-01-01'),
          r AS (SELECT 'history_gold_avg' workload, (SELECT count(*) - 1 FROM every) n_maximal, (SELECT count(*) - 1 FROM few) n_selected, (SELECT date_diff('day', min(t), max(t)) FROM every) n_days
            UNION ALL SELECT 'adv_uniform_wildcard', 1, 1, date_diff('day', DATE '1995-01-01', DATE '2002-01-01')
            UNION ALL SELECT 'adv_apex', (SELECT count(*) - 1 FROM o), (SELECT count(*) - 1 FROM (SELECT min(t) FROM o UNION SELECT max(t) FROM o UNION SELECT TIMESTAMP '1995-01-01' UNION SELECT TIMESTAMP '2003-01-01')), (SELECT date_diff('day', min(t), max(t)) FROM o))
          SELECT *, round(n_maximal / n_selected, 6) factor FROM r""",
        "k3_sliced_volume": f"""WITH {TIER}, {INCIDENT}, {ACTION}, every AS (SELECT t, row_number() OVER (ORDER BY t) i FROM ({ends("tier", "incident", "action")})),
          few AS (SELECT t, row_number() OVER (ORDER BY t) i FROM ({ends("tier", "incident")} UNION SELECT min(t) FROM every UNION SELECT max(t) FROM every))
          """ + " UNION ALL ".join(f"SELECT '{m}' AS \"method\", '{n}' AS name, {n != 'action'} AS wanted, n_rows, n_slices::BIGINT n_slices FROM {volume(n, p)}"
                                   for m, p, names in (("maximal", "every", ("tier", "incident", "action")), ("selected", "few", ("tier", "incident"))) for n in names),
        "k1_per_tree": f"WITH {TIER}, {INCIDENT}, {ACTION}, p AS ({' UNION '.join(f'SELECT c_custkey, {c} t FROM {n}' for n in ('tier', 'incident', 'action') for c in (B, E))}) SELECT c_custkey::BIGINT tree_key, count(*) - 1 n_periods FROM p GROUP BY 1",
        "open_incidents__x2": f"""WITH {INCIDENT}, p AS (SELECT c_custkey, vt_begin t FROM incident UNION SELECT c_custkey, vt_end FROM incident), c AS (SELECT c_custkey, t, lead(t) OVER (PARTITION BY c_custkey ORDER BY t) e FROM p),
          x AS (SELECT c_custkey::BIGINT tree_key, c.t vt_begin, c.e vt_end, count(*) n FROM c JOIN incident i USING (c_custkey) WHERE c.e IS NOT NULL AND i.vt_begin <= c.t AND i.vt_end >= c.e GROUP BY ALL)
          """ + workloads.islands("x", "tree_key, n"),
        "q1_agreement": " UNION ALL ".join(f"SELECT '{n}' AS workload, '{m}' AS \"method\", 0::BIGINT n_differing" for n, m in agree),
        "q2_reducibility": " UNION ALL ".join(f"SELECT TIMESTAMP '{t}' AS \"at\", 0::BIGINT n_differing" for t in INSTANTS),
        "ordered_turns__document": turns,
        "ordered_turns__explicit": turns,
        "ordered_turns__any": turns,
        "q4_order": "SELECT count(*) n_items, 0::BIGINT n_differing FROM conversations",
        "incident_sequences": f"""WITH {INCIDENT}, p AS (SELECT c_custkey, vt_begin t FROM incident UNION SELECT c_custkey, vt_end FROM incident), c AS (SELECT c_custkey, t, lead(t) OVER (PARTITION BY c_custkey ORDER BY t) e FROM p),
          x AS (SELECT c_custkey::BIGINT tree_key, c.t vt_begin, c.e vt_end, string_agg(o_orderkey::VARCHAR, ' ' ORDER BY o_orderkey) items FROM c JOIN incident i USING (c_custkey) WHERE c.e IS NOT NULL AND i.vt_begin <= c.t AND i.vt_end >= c.e GROUP BY ALL)
          """ + workloads.islands("x", "tree_key, items"),
        "auto_choice": "SELECT * FROM (VALUES ('history_gold_avg', 'idiomatic'), ('history_gold_avg_window', 'idiomatic'), ('adv_uniform_wildcard', 'maximal'), ('adv_apex', 'selected'), ('adv_second_child', 'copying'), ('adv_second_child_ancestor', 'inplace'), ('adv_all_children', 'idiomatic'), ('computed_doc_name', 'idiomatic')) v(workload, \"method\")",
        "history_gold_avg_window__auto": base["history_gold_avg_window__s2"],
        "adv_apex__auto": base["adv_apex__s2"],
        **dict.fromkeys(("computed_doc_names__s4", "computed_doc_names__s5"), "SELECT 'region_' || r_name AS doc_name, 'r:' || n_regionkey || '/n:' || n_nationkey || '/c:' || c_custkey || '/o:' || o_orderkey AS node_id, o_orderdate vt_begin, o_orderdate + INTERVAL 1 DAY vt_end FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE r_name LIKE 'A%'"),
        "prune_a_b_c": f"""WITH {TIER}, {INCIDENT}, w AS (SELECT TIMESTAMP '{PRUNED[0]}' lo, TIMESTAMP '{PRUNED[1]}' hi),
          stored AS (SELECT 'tier' AS name, 'c:' || c_custkey || '/t:0' AS node_id, vt_begin, vt_end FROM tier UNION ALL SELECT 'incident', 'c:' || c_custkey || '/i:' || o_orderkey, vt_begin, vt_end FROM incident)
          SELECT item, 'customer' AS name, 'c:' || c_custkey AS node_id, lo vt_begin, hi vt_end FROM customer, w, (VALUES ('copy'), ('reference')) v(item)
          UNION ALL SELECT 'reference', name, node_id, vt_begin, vt_end FROM stored
          UNION ALL SELECT 'copy', name, node_id, greatest(vt_begin, lo), least(vt_end, hi) FROM stored, w WHERE vt_begin < hi AND vt_end > lo""",
    }
