"""Documents published from the relational tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from strata_time.functions.periods import B, E
from strata_time.model.period import instant
from strata_time.sources.catalog import Catalog, Document, node

END_OF_EVENTS = "2024-01-31"


def days(begin: str, n: int | str) -> Column:
    """``begin`` plus a number, or SQL text for a number, of days."""
    return F.expr(f"{begin} + make_dt_interval({n})")


# -- typed views -------------------------------------------------------------------------------


def crm_customer(cat: Catalog) -> DataFrame:
    return cat.table("customer").select("c_custkey", "c_name", "c_mktsegment", "c_nationkey")


def crm_tier(cat: Catalog) -> DataFrame:
    """One version a customer and day: by the day's highest order, for 180 days or until the next."""
    day = cat.table("orders").groupBy("o_custkey", F.col("o_orderdate").alias(B)).agg(F.max(F.struct("o_orderkey", "o_totalprice")).alias("x"))
    following = F.lead(B).over(Window.partitionBy("o_custkey").orderBy(B))
    price = F.col("x.o_totalprice")
    tier = F.when(price >= 300000, "platinum").when(price >= 150000, "gold").otherwise("silver")
    return day.select(F.col("o_custkey").alias("c_custkey"), tier.alias("tier"), B, F.least(F.coalesce(following, days(B, 180)), days(B, 180)).alias(E))


def crm_incident(cat: Catalog) -> DataFrame:
    length = cat.table("lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.sum("l_quantity").cast("int").alias("n"))
    orders = cat.table("orders").select("o_orderkey", F.col("o_custkey").alias("c_custkey"), F.col("o_orderdate").alias(B))
    return orders.join(length, "o_orderkey", "left").select("c_custkey", "o_orderkey", B, days(B, "coalesce(n, 7)").alias(E))


def crm_action(cat: Catalog) -> DataFrame:
    order = Window.partitionBy("o_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")
    until = F.sum("l_quantity").over(order.rowsBetween(Window.unboundedPreceding, 0)).cast("int")
    orders = cat.table("orders").select("o_orderkey", "o_custkey", "o_orderdate")
    items = cat.table("lineitem").withColumnRenamed("l_orderkey", "o_orderkey").join(orders, "o_orderkey")
    return items.select(
        "o_orderkey", F.col("o_custkey").alias("c_custkey"), F.row_number().over(order).alias("action_no"), "l_partkey", "o_orderdate", until.alias("till"), F.col("l_quantity").cast("int").alias("q")
    ).select("o_orderkey", "c_custkey", "action_no", "l_partkey", days("o_orderdate", "till - q").alias(B), days("o_orderdate", "till").alias(E))


def siblings_ver(cat: Catalog) -> DataFrame:
    w = Window.partitionBy("user_id", "event_type").orderBy("ts")
    return cat.table("events").select("user_id", "event_type", "event_id", "value", F.col("ts").alias(B), F.coalesce(F.lead("ts").over(w), instant(END_OF_EVENTS)).alias(E))


def siblings_user(cat: Catalog) -> DataFrame:
    user = cat.table("events").groupBy("user_id").agg(F.min("ts").alias(B))
    return user.select("user_id", F.when(F.col("user_id") % 2 == 0, "a").otherwise("b").alias("wrapper"), B, instant(END_OF_EVENTS).alias(E))


def state_ver(cat: Catalog) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts")
    return cat.table("events").select("user_id", "event_type", "event_id", "value", F.col("ts").alias(B), F.coalesce(F.lead("ts").over(w), instant(END_OF_EVENTS)).alias(E))


def ship_item(cat: Catalog) -> DataFrame:
    orders = cat.table("orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_orderdate")
    items = cat.table("lineitem").join(orders, "l_orderkey")
    return items.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.least("o_orderdate", "l_shipdate").alias(B), F.expr("greatest(o_orderdate, l_shipdate) + interval 1 day").alias(E))


def dialogue_turn(cat: Catalog) -> DataFrame:
    start = F.expr("timestamp_ntz'1970-01-01' + make_dt_interval(0, 0, cast(turn as int))")
    return cat.table("conversations").select("conv_id", "turn", "role", "text", start.alias(B), F.expr("timestamp_ntz'1970-01-01' + make_dt_interval(0, 0, cast(turn + 1 as int))").alias(E))


def quality_ver(cat: Catalog) -> DataFrame:
    k = F.row_number().over(Window.partitionBy("source").orderBy("doc_id")) - 1
    labelled = cat.table("documents").select("doc_id", "source").join(cat.table("labels").select("doc_id", "quality"), "doc_id").withColumn("k", k)
    at = lambda n: F.expr(f"timestamp_ntz'2024-01-01' + make_dt_interval({n})")
    return labelled.select("source", "doc_id", "quality", at("k").alias(B), at("k + 1").alias(E))


def markup_elem(cat: Catalog) -> DataFrame:
    """Pages are not well-formed: elements are found by pattern, in order of appearance."""
    tags = F.posexplode(F.regexp_extract_all("html", F.lit(r"<([A-Za-z][A-Za-z0-9]*)[^>]*>([^<]*)"), F.lit(0)))
    found = cat.table("pages").select("page_id", tags.alias("pos", "m"))
    part = lambda g: F.regexp_extract("m", r"<([A-Za-z][A-Za-z0-9]*)[^>]*>([^<]*)", g)
    return found.select("page_id", "pos", F.lower(part(1)).alias("tag"), part(2).alias("text"))


# -- documents ---------------------------------------------------------------------------------


def publish_crm(cat: Catalog) -> Document:
    customer = F.concat(F.lit("c:"), F.col("c_custkey").cast("string"))
    incident = F.concat(customer, F.lit("/i:"), F.col("o_orderkey").cast("string"))
    key = F.col("c_custkey")
    tables = {
        "customer": node(crm_customer(cat), "customer", key, key, value=F.col("c_name"), pos=key, timed=False),
        "tier": node(crm_tier(cat), "tier", key, F.lit(0), customer, "attr", F.col("tier")),
        "incident": node(crm_incident(cat), "incident", key, F.col("o_orderkey"), customer, pos=F.col("o_orderkey")),
        "action": node(crm_action(cat), "action", key, F.col("action_no"), incident, value=F.col("l_partkey"), pos=F.col("action_no")),
    }
    return Document("crm", tables, {"": ("customer",), "customer": ("tier", "incident"), "incident": ("action",)}, ("tier", "incident", "action"), ("tier",))


def _between(df: DataFrame, begin: str, end: str) -> DataFrame:
    return df.withColumn(B, instant(begin)).withColumn(E, instant(end))


def _geography(cat: Catalog, begin: str, end: str) -> tuple[dict[str, DataFrame], Column]:
    of_nation = F.concat(F.lit("r:"), F.col("n_regionkey").cast("string"), F.lit("/n:"), F.col("n_nationkey").cast("string"))
    r = _between(cat.table("region"), begin, end)
    n = _between(cat.table("nation"), begin, end)
    tables = {
        "region": node(r, "region", F.col("r_regionkey"), F.col("r_regionkey"), value=F.col("r_name"), pos=F.col("r_regionkey")),
        "nation": node(n, "nation", F.col("n_regionkey"), F.col("n_nationkey"), F.concat(F.lit("r:"), F.col("n_regionkey").cast("string")), value=F.col("n_name"), pos=F.col("n_nationkey")),
    }
    return tables, of_nation


def publish_uniform(cat: Catalog) -> Document:
    tables, of_nation = _geography(cat, "1995-01-01", "2002-01-01")
    places = F.broadcast(cat.table("nation").select("n_nationkey", "n_regionkey"))  # 25 rows
    s = _between(cat.table("supplier").join(places, F.col("s_nationkey") == F.col("n_nationkey")), "1995-01-01", "2002-01-01")
    tables["supplier"] = node(s, "supplier", F.col("n_regionkey"), F.col("s_suppkey"), of_nation, value=F.col("s_name"), pos=F.col("s_suppkey"))
    return Document("uniform", tables, {"": ("region",), "region": ("nation",), "nation": ("supplier",)}, ("region", "nation", "supplier"))


def publish_apex(cat: Catalog, region_name: str | None = None) -> Document:
    """Long-lived region, nation and customer above orders of one day; of one region on demand."""
    tables, of_nation = _geography(cat, "1995-01-01", "2003-01-01")
    places = cat.table("nation").select("n_nationkey", "n_regionkey")
    if region_name is not None:
        one = cat.table("region").where(F.col("r_name") == region_name).select(F.col("r_regionkey").alias("n_regionkey"))
        places = places.join(F.broadcast(one), "n_regionkey")
        tables = {k: v.join(F.broadcast(one), v.tree_key == one.n_regionkey, "left_semi") for k, v in tables.items()}
    customers = cat.table("customer").join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey"))
    whole = _between(customers, "1995-01-01", "2003-01-01")
    of_customer = F.concat(of_nation, F.lit("/c:"), F.col("c_custkey").cast("string"))
    orders = cat.table("orders").join(customers, F.col("o_custkey") == F.col("c_custkey")).withColumn(B, F.col("o_orderdate")).withColumn(E, F.expr("o_orderdate + interval 1 day"))
    tables["customer"] = node(whole, "customer", F.col("n_regionkey"), F.col("c_custkey"), of_nation, value=F.col("c_name"), pos=F.col("c_custkey"))
    tables["segment"] = node(whole, "segment", F.col("n_regionkey"), F.lit(0), of_customer, "attr", F.col("c_mktsegment"))
    tables["order"] = node(orders, "order", F.col("n_regionkey"), F.col("o_orderkey"), of_customer, pos=F.col("o_orderkey"))
    below = {"": ("region",), "region": ("nation",), "nation": ("customer",), "customer": ("segment", "order")}
    return Document("apex" if region_name is None else f"region_{region_name}", tables, below, ("region", "nation", "customer", "segment", "order"), ("segment",))


def documents_by_name(cat: Catalog, names: DataFrame) -> Document:
    """The documents of regions whose names are rows (doc_name) known at run time only, as one.

    Names are joined with the names of the trees; a tree keeps the key of its region.
    """
    whole = publish_apex(cat)
    trees = cat.table("region").select(F.col("r_regionkey").alias("tree_key"), F.concat(F.lit("region_"), "r_name").alias("doc_name"))
    wanted = trees.join(names.select("doc_name").distinct(), "doc_name").select("tree_key")
    return Document("by_name", {n: t.join(wanted, "tree_key", "left_semi") for n, t in whole.tables.items()}, whole.below, whole.stamped, whole.attributes)


def publish_siblings(cat: Catalog) -> Document:
    key = F.col("user_id")
    wrapper = F.when(key % 2 == 0, "a").otherwise("b")
    top = F.concat(wrapper, F.lit(":0"))
    user = F.concat(top, F.lit("/u:"), key.cast("string"))
    tables = {}
    for w in ("a", "b"):
        made = cat.spark.range(1).select(F.lit(0).alias("k"))
        tables[w] = node(made, w, F.col("k"), F.col("k"), timed=False)
    users = siblings_user(cat)
    tables["user"] = node(users, "user", key, key, top, pos=key)
    version = siblings_ver(cat)
    # Every event type is an element name of its own; their table is one, read by wildcard.
    tables["event"] = node(version, "event", key, F.col("event_type"), user, value=F.concat_ws("|", F.col("event_type"), F.col("event_id").cast("string")))
    return Document("siblings", tables, {"": ("a", "b"), "a": ("user",), "b": ("user",), "user": ("event",)}, ("user", "event"), shared=("a", "b"))


def publish_state(cat: Catalog) -> Document:
    key = F.col("user_id")
    user = F.concat(F.lit("u:"), key.cast("string"))
    users = cat.table("events").select("user_id").distinct()
    tables = {
        "user": node(users, "user", key, key, pos=key, timed=False),
        "state": node(state_ver(cat), "state", key, F.lit(0), user, "attr", F.col("event_type")),
    }
    return Document("state", tables, {"": ("user",), "user": ("state",)}, ("state",), ("state",))


def publish_ship(cat: Catalog) -> Document:
    key = F.col("l_orderkey")
    items = ship_item(cat)
    order = F.concat(F.lit("o:"), key.cast("string"))
    hull = items.groupBy("l_orderkey").agg(F.min(B).alias(B), F.max(E).alias(E))
    tables = {
        "order": node(hull, "order", key, key, pos=key),
        "item": node(items, "item", key, F.concat_ws("-", "l_linenumber", "l_partkey", "l_suppkey"), order, value=F.col("l_partkey"), pos=F.col("l_linenumber")),
    }
    return Document("ship", tables, {"": ("order",), "order": ("item",)}, ("order", "item"))


def publish_dialogue(cat: Catalog) -> Document:
    key = F.col("conv_id")
    turns = dialogue_turn(cat)
    conv = F.concat(F.lit("c:"), key.cast("string"))
    turn = F.concat(conv, F.lit("/t:"), F.col("turn").cast("string"))
    hull = turns.groupBy("conv_id").agg(F.min(B).alias(B), F.max(E).alias(E))
    tables = {
        "conversation": node(hull, "conversation", key, key, pos=key),
        "turn": node(turns, "turn", key, F.col("turn"), conv, value=F.col("turn"), pos=F.col("turn")),
        "role": node(turns, "role", key, F.lit(0), turn, "attr", F.col("role")),
        "text": node(turns, "text", key, F.lit(0), turn, value=F.col("text")),
    }
    return Document("dialogue", tables, {"": ("conversation",), "conversation": ("turn",), "turn": ("role", "text")}, ("conversation", "turn", "role", "text"), ("role",))


def publish_quality(cat: Catalog) -> Document:
    v = quality_ver(cat)
    tree = F.xxhash64("source")
    source = F.concat(F.lit("s:"), F.col("source"))
    doc = F.concat(source, F.lit("/d:"), F.col("doc_id").cast("string"))
    tables = {
        "source": node(v.select("source").distinct(), "source", tree, F.col("source"), value=F.col("source"), timed=False),
        "document": node(v, "document", tree, F.col("doc_id"), source, pos=F.col("doc_id")),
        "quality": node(v, "quality", tree, F.lit(0), doc, "attr", F.col("quality")),
    }
    return Document("quality", tables, {"": ("source",), "source": ("document",), "document": ("quality",)}, ("document", "quality"), ("quality",))


def publish_markup(cat: Catalog) -> Document:
    key = F.col("page_id")
    page = F.concat(F.lit("p:"), key.cast("string"))
    tables = {
        "page": node(cat.table("pages"), "page", key, key, value=F.col("url"), pos=key, timed=False),
        "element": node(markup_elem(cat), "element", key, F.col("pos"), page, value=F.col("tag"), pos=F.col("pos"), timed=False),
    }
    return Document("markup", tables, {"": ("page",), "page": ("element",)})


def open_catalog(spark: SparkSession, sf_dir: str) -> Catalog:
    cat = Catalog(spark, sf_dir)
    for name, maker in (("crm", publish_crm), ("uniform", publish_uniform), ("apex", publish_apex), ("siblings", publish_siblings), ("state", publish_state),
                        ("ship", publish_ship), ("dialogue", publish_dialogue), ("quality", publish_quality), ("markup", publish_markup)):
        cat.register(name, maker)
    for region in ("AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST"):  # fixed values of the given table
        cat.register(f"region_{region}", lambda c, r=region: publish_apex(c, r))
    return cat
