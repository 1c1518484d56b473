"""The layer in front of the engine: modes, slicing methods, stamping and coalescing."""

from __future__ import annotations

from dataclasses import dataclass, replace
from datetime import datetime, timedelta

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strata_time.functions.periods import B, E, clip_to_window, contains_instant
from strata_time.model.period import BOT, EOT, Period, instant
from strata_time.operators.coalesce import coalesce_timeline, coalesce_values
from strata_time.operators.points import endpoints, fragment, hull, periods_between, settled, slice_rows, stamped_runs, with_domain_ends
from strata_time.plans.analyze import SlicingUnsupported, Statistics, check_method, choose_method, documents_of, fuse_let, names_of
from strata_time.plans.evaluate import Evaluator, Frame
from strata_time.plans.parse import parse_query
from strata_time.plans.syntax import Call, Doc, For, ModalQuery, Node, Path, SetOp, inline, substitute
from strata_time.sources.catalog import Catalog, Document


@dataclass
class Run:
    """A sequenced answer before coalescing, with what its evaluation used.

    Whole slices are one row a constant period in ``rows``, and one row a run of them in ``runs``.
    """

    rows: DataFrame
    runs: DataFrame
    value: list[str]
    single: bool  # one time line, disjoint rows
    cp: DataFrame | None
    evaluator: Evaluator
    numbered: DataFrame | None = None  # whole slices: the runs by numbers of constant periods

    def size(self) -> DataFrame:
        """One row, value: how many rows there are in ``rows``; runs are counted by their lengths."""
        if self.numbered is None:
            return self.rows.agg(F.count("*").alias("value"))
        return self.numbered.agg(F.coalesce(F.sum(F.col(E) - F.col(B)), F.lit(0)).alias("value"))


def _domain(docs: list[Document], window: Period | None, cat: Catalog, read: list[str] | None = None) -> DataFrame:
    """read: names that later steps read; all, if not given."""
    if window is not None:
        return cat.spark.range(1).select(instant(window.begin).alias("lo"), instant(window.end).alias("hi"))
    stamped = [d.stamps(n, read is None or n in read) for d in docs for n in d.stamped]
    if not stamped:
        return cat.spark.range(1).select(instant(BOT).alias("lo"), instant(EOT).alias("hi"))
    return hull(stamped)


def mentioned_names(tree: Node, doc: Document) -> list[str]:
    """Stamped names that a query mentions, each with its nearest stamped ancestor if it has no stamp."""
    out = []
    for n in names_of(tree):
        if n in doc.tables:
            out.append(n if n in doc.stamped else next((a for a in doc.ancestors(n) if a in doc.stamped), n))
    return [n for n in dict.fromkeys(out) if n in doc.stamped]


def constant_periods(tree: Node, cat: Catalog, window: Period | None, method: str) -> DataFrame:
    """Constant periods of the whole documents, or of the names that the query mentions."""
    docs = [cat.document(n) for n in documents_of(tree, cat.default)]
    read = _read_names(tree)
    # The ends of all periods are among the points of all stamped names: the domain is not worked out again.
    whole = window is None and method == "maximal" and all(d.stamped for d in docs)
    domain = None if whole else _domain(docs, window, cat, read)
    points = None
    for d in docs:
        names = d.stamped if method == "maximal" else mentioned_names(tree, d)
        for n in names:
            rows = d.stamps(n, read is None or n in read)
            p = endpoints(rows if window is None else clip_to_window(rows, window))
            points = p if points is None else points.unionByName(p)
    if whole:
        return periods_between(points.distinct())
    points = domain.select(F.col("lo").alias("t")).limit(0) if points is None else points
    return periods_between(with_domain_ends(points, domain))


def _read_names(tree: Node) -> list[str] | None:
    """Names that a query's steps read besides the periods of the documents; None if they may be any."""
    axes = {getattr(s, "axis", "child") for s in tree.walk()}
    wild = any(getattr(s, "test", "") == "*" for s in tree.walk())
    return None if wild or not axes <= {"child", "attribute", "descendant", "self"} else names_of(tree)


def slice_sequenced(tree: Node, cat: Catalog, window: Period | None = None, method: str = "inplace", unfold: str = "day") -> Run:
    """Evaluate a query at every instant by one of the five methods, or by unfolding into granules."""
    check_method(tree, method)
    if method in ("maximal", "selected", "unfold"):
        cp = unfolded(tree, cat, window, unfold) if method == "unfold" else constant_periods(tree, cat, window, method)
        cp = settled(cp)
        ev = Evaluator(cat, cp=cp)
    else:
        names = [d for d in documents_of(tree, cat.default) if d is not None] or [_folded(d) for d in tree.walk() if isinstance(d, Doc)]
        domain = settled(_domain([cat.document(n) for n in names], window, cat, _read_names(tree)))
        wild = ["*"] if any(getattr(s, "test", "") == "*" for s in tree.walk()) else []
        ev = Evaluator(cat, domain=domain, copying=method == "copying", fused=method == "idiomatic", mentioned=names_of(tree) + wild)
        if method == "idiomatic":
            tree = fuse_let(tree)
    frame = Frame(None)
    if isinstance(tree, (Path, SetOp)):
        items = ev.nodes(tree, frame)
        value = ["i_node", "i_name", "i_value"]
        rows, single = items.df.select(*value, "i_pos", *ev.time), False
    elif isinstance(tree, For):
        inner = ev.bind(tree, frame)
        out, _ = ev.single(tree.result, inner)
        value = [*inner.keys, "val"]
        rows, single = out, False
    else:
        rows, _ = ev.single(tree, frame)
        value, single = ["val"], True
    runs, numbered = rows, rows if ev.sliced else None
    if ev.sliced:
        runs = stamped_runs(rows, ev.cp)
        rows = rows.withColumn("cp_id", F.explode(F.sequence(F.col(B), F.col(E) - 1))).drop(B, E).join(ev.cp, "cp_id")
    return Run(rows, runs, value, single, ev.cp, ev, numbered)


def _folded(d: Doc) -> str:
    """A computed name whose parts are literals."""
    c = d.computed
    if isinstance(c, Call) and c.name == "concat":
        return "".join(str(a.value) for a in c.args)
    return str(c.value)


def unfolded(tree: Node, cat: Catalog, window: Period | None, granule: str) -> DataFrame:
    """One period a granule; endpoints must lie on granules. A baseline for small domains."""
    docs = [cat.document(n) for n in documents_of(tree, cat.default)]
    step = F.expr(f"interval 1 {granule}")
    domain = _domain(docs, window, cat)
    at = domain.select(F.explode(F.sequence("lo", F.col("hi") - step, step)).alias(B))
    return at.select((F.expr(f"timestampdiff({granule.upper()}, timestamp_ntz'1970-01-01', {B})")).cast("long").alias("cp_id"), B, (F.col(B) + step).alias(E))


def coalesced(run: Run) -> DataFrame:
    if run.single:
        return coalesce_timeline(run.runs.select(*run.value, B, E), "val")
    return coalesce_values(run.runs, run.value)


def fold_computed(tree: Node) -> Node:
    """Document names that fold to literals, as run time would give them."""
    if isinstance(tree, Doc) and tree.computed is not None:
        from strata_time.plans.syntax import Literal

        return Doc(None, Literal(_folded(tree)))
    changed = {}
    for k, v in tree.__dict__.items():
        if isinstance(v, Node):
            changed[k] = fold_computed(v)
        elif isinstance(v, tuple) and any(isinstance(x, Node) for x in v):
            changed[k] = tuple(fold_computed(x) if isinstance(x, Node) else x for x in v)
    return replace(tree, **changed) if changed else tree


def statistics(tree: Node, cat: Catalog, window: Period | None) -> Statistics:
    """Approximate numbers of change points, of all stamped names and of those mentioned, in one pass, and the window's share."""
    docs = [cat.document(d or _folded(c)) for d, c in ((c.name if c.computed is None else None, c) for c in tree.walk() if isinstance(c, Doc))]
    docs = list({d.name: d for d in docs}.values())
    rows = None
    for d in docs:
        named = mentioned_names(tree, d)
        for n in d.stamped:
            r = endpoints(d.tables[n] if window is None else clip_to_window(d.tables[n], window)).withColumn("named", F.lit(n in named))
            rows = r if rows is None else rows.unionByName(r)
    if rows is None:
        return Statistics(0, 0)
    got = rows.agg(F.approx_count_distinct("t").alias("n"), F.approx_count_distinct(F.when(F.col("named"), F.col("t"))).alias("m")).first()
    if window is None:
        return Statistics(got["n"], got["m"])
    whole = _domain(docs, None, cat).first()
    length = (window.end - window.begin) / max(whole["hi"] - whole["lo"], timedelta(microseconds=1))
    return Statistics(got["n"], got["m"], min(1.0, length))


def chosen_method(tree: Node, cat: Catalog, window: Period | None = None) -> tuple[str, str]:
    """The method that the rules choose for these documents, and why."""
    return choose_method(tree, statistics(tree, cat, window))


def run_sequenced(tree: Node, cat: Catalog, window: Period | None = None, method: str = "inplace", coalesce: bool = True) -> DataFrame:
    """The answer at every instant; method 'auto' asks the chooser."""
    if method == "auto":
        method, _ = chosen_method(tree, cat, window)
    tree = fold_computed(tree)
    run = slice_sequenced(tree, cat, window, method)
    return coalesced(run) if coalesce else run.rows.select(*run.value, B, E)


def run_ordered(tree: Path, cat: Catalog, window: Period | None = None, order: str = "document", by: tuple[str, ...] = ()) -> DataFrame:
    """The items of a path, constant period by constant period, in an order.

    Periods are those of the items alone. Order 'document' is by tree, parent and place among
    siblings; 'explicit' by the columns ``by`` and then as 'document'; 'any' does not sort. The sort
    keys are columns of the answer, since rows of a table have no order of their own.
    """
    domain = settled(_domain([cat.document(d) for d in documents_of(tree, cat.default)], window, cat))
    ev = Evaluator(cat, domain=domain, mentioned=names_of(tree))
    items = settled(ev.items(tree, Frame(None)).df)
    rows = slice_rows(items, cp := settled(periods_between(endpoints(items)))).join(cp, "cp_id")
    place = ["i_tree", "i_parent", "i_pos", "i_node"]
    rows = rows.select(B, E, *place, "i_name", "i_value")
    return rows if order == "any" else rows.orderBy(B, *(by if order == "explicit" else ()), *place)


def snapshot_catalog(cat: Catalog, t: Column | datetime | str) -> Catalog:
    """The documents as they are at one instant: what is valid then, over the whole time line."""
    at = instant(t) if isinstance(t, (str, datetime)) else t
    out = Catalog(cat.spark, cat.sf_dir, default=cat.default)
    for name in cat.names():

        def made(_, name=name):
            d = cat.document(name)
            now = {n: x.where(contains_instant(at)).withColumn(B, instant(BOT)).withColumn(E, instant(EOT)) for n, x in d.tables.items()}
            return Document(d.name, now, d.below, (), d.attributes, d.shared)

        out.register(name, made)
    return out


def run_current(tree: Node, cat: Catalog, now: datetime | str | None = None) -> DataFrame:
    """The conventional query on the snapshot at ``now``; the answer has no time."""
    at = F.current_timestamp().cast("timestamp_ntz") if now is None else instant(now)
    snap = snapshot_catalog(cat, at)
    one = cat.spark.range(1).select(F.lit(0).cast("long").alias("cp_id"), instant(BOT).alias(B), instant(EOT).alias(E))
    ev = Evaluator(snap, cp=one)
    if isinstance(tree, (Path, SetOp)):
        return ev.nodes(tree, Frame(None)).df.select("i_node", "i_name", "i_value")
    if isinstance(tree, For):
        inner = ev.bind(tree, Frame(None))
        out, _ = ev.single(tree.result, inner)
        return out.select(*inner.keys, "val")
    return ev.single(tree, Frame(None))[0].select("val")


def run_loop(tree: Node, cat: Catalog, window: Period, most: int = 200) -> DataFrame:
    """One snapshot query a constant period, in a loop: the definition itself, for tests."""
    periods = constant_periods(tree, cat, window, "maximal").orderBy(B).collect()
    if len(periods) > most:
        raise SlicingUnsupported(f"{len(periods)} periods are too many for a loop")
    out = None
    for p in periods:
        rows = run_current(tree, cat, p[B]).withColumn(B, instant(p[B])).withColumn(E, instant(p[E]))
        out = rows if out is None else out.unionByName(rows)
    return out


def dispatch(text: str, cat: Catalog, now: datetime | str | None = None, method: str = "inplace", representational=None) -> DataFrame:
    """Run a query text in the mode that its first word names."""
    q: ModalQuery = parse_query(text)
    tree = inline(q.body, q.functions)
    if q.mode == "current":
        return run_current(tree, cat, now)
    if q.mode == "sequenced":
        return run_sequenced(tree, cat, Period(*q.window) if q.window else None, method)
    if representational is None:
        return run_stored(tree, cat)
    return representational(tree, cat)


def run_stored(tree: Node, cat: Catalog) -> DataFrame:
    """The query on the stored rows, periods being plain data: every version counts as an element."""
    out = Catalog(cat.spark, cat.sf_dir, default=cat.default)
    for name in cat.names():

        def made(_, name=name):
            d = cat.document(name)
            always = {n: x.withColumn(B, instant(BOT)).withColumn(E, instant(EOT)) for n, x in d.tables.items()}
            return Document(d.name, always, d.below, (), d.attributes, d.shared)

        out.register(name, made)
    return run_current(tree, out, "2000-01-01")


__all__ = ["Run", "clip_to_window", "coalesced", "constant_periods", "dispatch", "fragment", "run_current", "run_loop", "run_sequenced", "run_stored", "slice_sequenced", "snapshot_catalog", "substitute"]
