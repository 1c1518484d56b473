"""Loop-lifted evaluation of query trees.

A frame is a table of iterations: its ``keys`` tell them apart, each variable has the columns of
its item, and each row has a time. Time is one of two things. For the methods that slice whole
documents it is numbers of constant periods, the key that every step of the conventional plan has
besides its own. For the methods that slice each expression it is a period: steps intersect, functions
cut at the points of their arguments. No method runs a job per period or item.

A row that stays the same in neighbouring constant periods is one slice in each of them. Such slices
are held as one run, from the first number up to the one after the last, and rows meet in the numbers
that their runs share. They are taken apart where one time line meets another, and in ``Run.rows``.

The per-expression methods differ in what an item carries: in-place items are references, whose
children are fetched by a join on the tree; copied items carry their pruned subtree as a nested
array and steps unpack it; the idiomatic method runs each stretch of a path between predicates as
one chain of joins with a single intersection at its end.

Where whole documents are sliced, elements without stamps are one run of all constant periods.

A loop over a document inside another loop has an iteration for each pair of items that are valid
together. The frame knows both as its sides, and an aggregate of values that need one side only takes
them as often as the other has iterations at the same time, without writing the pairs out.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from strata_time.functions.periods import B, E
from strata_time.model.period import Period, instant
from strata_time.operators.coalesce import coalesce_values
from strata_time.operators.joins import interval_join, seq_setop
from strata_time.operators.points import block_of, endpoints, keyed_sweep, minute_of, ordinals, periods_between, prefix_sums, settled, slice_rows, with_domain_ends
from strata_time.plans.analyze import SlicingUnsupported, names_of
from strata_time.plans.syntax import Arith, Call, Compare, Doc, For, Here, If, Let, Literal, Logic, Node, Path, Quantified, SetOp, Step, Typeswitch, Var, free_variables
from strata_time.sources.catalog import NODE, Catalog, Document

ITEM = ("tree", "node", "parent", "name", "value", "pos")


@dataclass
class Frame:
    df: DataFrame | None  # None: the single empty iteration
    keys: list[str] = field(default_factory=list)
    vars: dict[str, tuple[Document, list[str]]] = field(default_factory=dict)  # variable -> document, element names
    seqs: dict[str, tuple[Items, list[str]]] = field(default_factory=dict)  # variable of a let -> its items, and the keys they have
    sides: list[Frame] = field(default_factory=list)  # loops that do not depend on each other: df has their rows that are valid together


@dataclass
class Items:
    """A sequence: the frame's columns, then the item's, then time. names: possible element names."""

    df: DataFrame
    doc: Document
    names: list[str]
    sub: bool = False


@dataclass
class Evaluator:
    cat: Catalog
    lo: Column | None = None  # domain, for periods
    hi: Column | None = None
    domain: DataFrame | None = None  # one row lo, hi
    cp: DataFrame | None = None  # constant periods, for slices
    copying: bool = False
    fused: bool = False
    mentioned: list[str] = field(default_factory=list)
    counts: dict[str, int] = field(default_factory=dict)

    # -- time ------------------------------------------------------------------------------

    @property
    def sliced(self) -> bool:
        return self.cp is not None

    @property
    def time(self) -> list[str]:
        return [B, E]

    def _timed(self, df: DataFrame) -> DataFrame:
        """Document rows within the domain, as runs of slices or clipped periods."""
        if self.sliced:
            self.counts["whole slicings"] = self.counts.get("whole slicings", 0) + 1
            return ordinals(df, self.cp).withColumn(B, F.col("ob")).withColumn(E, F.col("oe") + 1).drop("ob", "oe")
        d = F.broadcast(self.domain)  # one row
        return df.join(d).withColumn(B, F.greatest(B, "lo")).withColumn(E, F.least(E, "hi")).drop("lo", "hi").where(F.col(B) < F.col(E))

    def _meet(self, left: DataFrame, right: DataFrame, on: Column, clip: bool = True) -> DataFrame:
        """Rows of both that agree and are valid together. The right side's time is called r*."""
        right = right.withColumnRenamed(B, "r_b").withColumnRenamed(E, "r_e")
        if clip and not self.sliced:
            self.counts["clips"] = self.counts.get("clips", 0) + 1
        out = left.join(right, on & (left[B] < F.col("r_e")) & (F.col("r_b") < left[E]))
        return out.withColumn("n_b", F.greatest(B, "r_b")).withColumn(E, F.least(E, "r_e")).withColumn(B, F.col("n_b")).drop("n_b", "r_b", "r_e")

    # -- paths -----------------------------------------------------------------------------

    def _table(self, doc: Document, names: list[str], prefix: str = "i") -> DataFrame:
        rows = doc.nodes(names)
        always = self.sliced and not any(n in doc.stamped for n in names)
        rows = self._always(rows) if always else self._timed(rows)
        renamed = {"tree_key": "tree", "node_id": "node", "parent_id": "parent", "name": "name", "value": "value", "pos": "pos"}
        return rows.select(*[F.col(a).alias(f"{prefix}_{b}") for a, b in renamed.items()], *self.time)

    def _line(self) -> DataFrame:
        """One row: all constant periods as one run."""
        ends = self.cp.agg(F.min("cp_id").alias(B), (F.max("cp_id") + 1).alias(E))
        return ends.where(F.col(B).isNotNull())

    def _always(self, rows: DataFrame) -> DataFrame:
        return rows.drop(B, E).join(F.broadcast(self._line()))  # one row

    def _apart(self, df: DataFrame) -> DataFrame:
        """One row a slice, with the number of its constant period."""
        return df.withColumn("cp_id", F.explode(F.sequence(F.col(B), F.col(E) - 1))).drop(B, E)

    def _met(self, left: DataFrame, right: DataFrame) -> DataFrame:
        """Rows valid together, without keys: period by period."""
        if not self.sliced:
            return interval_join(left, right)
        both = self._apart(left).join(self._apart(right), "cp_id")
        return both.withColumn(B, F.col("cp_id")).withColumn(E, F.col("cp_id") + 1).drop("cp_id")

    def items(self, p: Path, frame: Frame) -> Items:
        return self.path(p, frame)

    def nodes(self, tree: Node, frame: Frame) -> Items:
        """A path, or a set operation on paths into one document, with the time of all items."""
        if isinstance(tree, Path):
            return self.items(tree, frame)
        if not isinstance(tree, SetOp):
            raise SlicingUnsupported("a sequence of nodes is a path or a set operation")
        left, right = self.nodes(tree.left, frame), self.nodes(tree.right, frame)
        if left.doc is not right.doc:
            raise SlicingUnsupported("set operations take nodes of one document")
        a, b = left.df, right.df.select(*left.df.columns)
        df = seq_setop(a, b, [c for c in a.columns if c not in self.time], tree.op)
        return Items(df, left.doc, list(dict.fromkeys(left.names + right.names)))

    def _document(self, d: Doc) -> Document:
        if d.computed is not None:
            if not isinstance(d.computed, Literal):
                raise SlicingUnsupported("a computed name must fold to a literal or be given by iterate_documents")
            return self.cat.document(str(d.computed.value))
        return self.cat.document(d.name) if d.name else self.cat.input()

    def path(self, p: Path, frame: Frame, here: Items | None = None) -> Items:
        steps = list(p.steps)
        if isinstance(p.source, Doc):
            if frame.keys:
                return self._everywhere(p, frame)
            doc = self._document(p.source)
            first, steps = steps[0], steps[1:]
            names = [n for n in (doc.descendants("") if first.axis == "descendant" else doc.children("")) if first.test in ("*", n)]
            if names:
                items = Items(self._table(doc, names), doc, names)
            else:
                items = Items(self._table(doc, list(doc.children(""))).where(F.lit(False)), doc, [])
            if self.copying:
                items = self._with_copies(items)
            items = self._predicates(items, first, frame)
        elif isinstance(p.source, Var) and p.source.name in frame.seqs:
            items, keys = frame.seqs[p.source.name]
            if frame.keys != keys:  # within a loop: the items of the piece that an iteration lies in
                right = items.df.select(*[F.col(k).alias("q_" + k) for k in keys], *[c for c in items.df.columns if c.startswith("i_")], B, E)
                on = reduce(lambda a, b: a & b, [frame.df[k] == F.col("q_" + k) for k in keys])
                items = replace(items, df=self._meet(frame.df, right, on).drop(*["q_" + k for k in keys]))
        elif isinstance(p.source, Var):
            doc, names = frame.vars[p.source.name]
            v = p.source.name
            columns = [F.col(f"v_{v}_{c}").alias(f"i_{c}") for c in ITEM]
            sub = f"v_{v}_sub" in frame.df.columns
            items = Items(frame.df.select("*", *columns, *([F.col(f"v_{v}_sub").alias("i_sub")] if sub else [])), doc, names, sub)
        elif isinstance(p.source, Here):
            items = here
        else:
            raise SlicingUnsupported("a path starts from a document, a variable or the context item")
        while steps:
            run = self._stretch(steps) if self.fused else steps[:1]
            steps = steps[len(run) :]
            items = self._predicates(self._chain(items, run) if len(run) > 1 else self._step(items, run[0]), run[-1], frame)
        return items

    def _everywhere(self, p: Path, frame: Frame) -> Items:
        """A document's items in every iteration that is valid together with them."""
        if free_variables(p):
            raise SlicingUnsupported("tests of a document inside a loop must not use the loop's variables")
        alone = self.items(p, Frame(None))
        df = self._met(frame.df, alone.df)
        return replace(alone, df=df.withColumn("i_sub", self._pruned(F.col("i_sub"))) if alone.sub else df)

    def _stretch(self, steps: list[Step]) -> list[Step]:
        """The first steps up to one with predicates, as long as all go to named children."""
        run: list[Step] = []
        for s in steps:
            if s.axis != "child" or s.test == "*":
                break
            run.append(s)
            if s.predicates:
                break
        return run or steps[:1]

    def _chain(self, items: Items, steps: list[Step]) -> Items:
        """Several child steps as one chain of joins; periods are intersected once, at the end."""
        doc, names = items.doc, items.names
        out = items.df.withColumnsRenamed({f"i_{c}": f"{c}0" for c in ITEM} | {B: "b0", E: "e0"})
        for k, s in enumerate(steps, 1):
            below = [n for n in dict.fromkeys(n for top in names for n in doc.children(top)) if n == s.test and n not in doc.attributes]
            if not below:
                return self._unnamed(items, s)
            right = self._table(doc, below, "r").withColumnsRenamed({f"r_{c}": f"{c}{k}" for c in ITEM} | {B: f"b{k}", E: f"e{k}"})
            on = F.col(f"node{k - 1}") == F.col(f"parent{k}")
            out = out.join(right, on if set(names) & set(doc.shared) else on & (F.col(f"tree{k - 1}") == F.col(f"tree{k}")))
            names = below
        k = len(steps)
        self.counts["clips"] = self.counts.get("clips", 0) + 1
        begins, ends = ([f"{x}{i}" for i in range(k + 1)] for x in "be")
        out = out.withColumn(B, F.greatest(*begins)).withColumn(E, F.least(*ends)).where(F.col(B) < F.col(E))
        keep = [c for c in items.df.columns if not c.startswith("i_") and c not in (B, E)]
        return Items(out.select(*keep, *[F.col(f"{c}{k}").alias(f"i_{c}") for c in ITEM], B, E), doc, names)

    def _below(self, items: Items, right: DataFrame, up: str) -> Column:
        """Joins on the tree and a column that holds the id of the item above."""
        same = items.df["i_node"] == F.col(up)
        return same if set(items.names) & set(items.doc.shared) else same & (items.df["i_tree"] == F.col("r_tree"))

    def _upwards(self, doc: Document, names: list[str], node: str) -> Column:
        """Ids of the nodes above one that may have these names, as rows."""
        ups = F.array(*[F.substring_index(node, "/", d) for d in doc.depths(names)])
        return F.explode(F.array_distinct(F.filter(ups, lambda x: x != F.col(node))))

    def _with_copies(self, items: Items) -> Items:
        """Each item with the parts of its subtree that the query mentions, as one array."""
        wanted = [n for top in items.names for n in items.doc.descendants(top) if not self.mentioned or n in self.mentioned or "*" in self.mentioned]
        wanted = list(dict.fromkeys(wanted))
        if not wanted:
            return replace(items, df=items.df.withColumn("i_sub", F.array().cast(_SUB)), sub=True)
        below = self._timed(items.doc.nodes(wanted)).select(
            F.col("tree_key").alias("s_tree"), self._upwards(items.doc, items.names, "node_id").alias("s_top"),
            F.struct("node_id", "parent_id", "name", "value", "pos", F.col(B).alias("b"), F.col(E).alias("e")).alias("s"),
        )
        below = below.join(items.df.select(F.col("i_node").alias("s_top")).distinct(), "s_top", "left_semi")
        below = below.groupBy("s_top").agg(F.collect_list("s").alias("i_sub"))
        df = items.df.join(below, items.df.i_node == below.s_top, "left").drop("s_top")
        return replace(items, df=df.withColumn("i_sub", self._pruned(F.coalesce("i_sub", F.array().cast(_SUB)))), sub=True)

    def _pruned(self, sub: Column) -> Column:
        """The copy cut to the item's period: branches outside go, stamps inside are trimmed."""
        self.counts["prunings"] = self.counts.get("prunings", 0) + 1
        inside = F.filter(sub, lambda x: (x["b"] < F.col(E)) & (x["e"] > F.col(B)))
        return F.transform(inside, lambda x: x.withField("b", F.greatest(x["b"], F.col(B))).withField("e", F.least(x["e"], F.col(E))))

    def _step(self, items: Items, s: Step) -> Items:
        doc, names = items.doc, items.names
        below = {"child": doc.children, "attribute": doc.children, "descendant": doc.descendants}
        if s.axis in below:
            found = [n for top in names for n in below[s.axis](top)]
            # Attributes and stamps are hidden from a wildcard.
            found = [n for n in dict.fromkeys(found) if (s.axis == "attribute") == (n in doc.attributes) and s.test in ("*", n)]
            if s.axis != "attribute" and s.test in doc.attributes:
                found = []
            if not found:
                return self._unnamed(items, s)
            if items.sub:
                return self._unpack(items, found, s.axis)
            right = self._table(doc, found, "r")
            if s.axis == "descendant":
                right = right.withColumn("r_up", self._upwards(doc, names, "r_node"))
            on = self._below(items, right, "r_up" if s.axis == "descendant" else "r_parent")
            return Items(self._shifted(self._meet(items.df, right, on)), doc, found)
        if s.axis in ("parent", "ancestor"):
            above = [n for low in names for n in (doc.ancestors(low) if s.axis == "ancestor" else doc.parents(low)) if s.test in ("*", n)]
            above = list(dict.fromkeys(above))
            if not above:
                return Items(items.df.where(F.lit(False)), doc, [])
            up = F.explode(F.array("i_parent")) if s.axis == "parent" else self._upwards(doc, above, "i_node")
            lower = items.df.withColumn("i_up", up)
            right = self._table(doc, above, "r")
            return Items(self._shifted(self._meet(lower, right, lower["i_up"] == F.col("r_node"))), doc, above)
        if s.axis == "self":
            return replace(items, df=items.df.where(F.lit(True) if s.test == "*" else F.col("i_name") == s.test))
        if s.axis in ("following-sibling", "preceding-sibling"):
            near = [n for p in dict.fromkeys(p for low in names for p in doc.parents(low) or [""]) for n in doc.children(p) if n not in doc.attributes and s.test in ("*", n)]
            near = list(dict.fromkeys(near))
            if not near:
                return Items(items.df.where(F.lit(False)), doc, [])
            right = self._table(doc, near, "r")
            mine, theirs = F.struct(items.df["i_pos"], items.df["i_node"]), F.struct("r_pos", "r_node")
            later = theirs > mine if s.axis.startswith("following") else theirs < mine
            return Items(self._shifted(self._meet(items.df, right, (items.df["i_tree"] == F.col("r_tree")) & (items.df["i_parent"] == F.col("r_parent")) & later)), doc, near)
        raise SlicingUnsupported(f"axis {s.axis}")

    def _unnamed(self, items: Items, s: Step) -> Items:
        """A step to a name that the document does not have below these items: their children are read, and none has it."""
        doc = items.doc
        under = doc.descendants if s.axis == "descendant" else doc.children
        below = [n for n in dict.fromkeys(n for top in items.names for n in under(top)) if n != s.test]
        if not below:
            return Items(items.df.where(F.lit(False)), doc, [], items.sub)
        named = doc.nodes(below).where(F.col("name") == s.test).select(F.col("parent_id").alias("u_parent"))
        return Items(items.df.join(named, F.col("i_node") == F.col("u_parent"), "left_semi"), doc, [], items.sub)

    def _shifted(self, df: DataFrame) -> DataFrame:
        """The step's result becomes the item."""
        keep = [c for c in df.columns if not c.startswith(("i_", "r_"))]
        return df.select(*dict.fromkeys(keep), *[F.col(f"r_{c}").alias(f"i_{c}") for c in ITEM])

    def _unpack(self, items: Items, found: list[str], axis: str) -> Items:
        keep = [c for c in items.df.columns if not c.startswith("i_") and c not in (B, E)]
        mine = F.filter("i_sub", lambda x: x["name"].isin(*found) & ((x["parent_id"] == F.col("i_node")) if axis != "descendant" else F.lit(True)) & (x["b"] < F.col(E)) & (x["e"] > F.col(B)))
        deeper = any(items.doc.children(n) for n in found)
        df = items.df.select(*keep, "i_tree", F.col("i_sub").alias("o_sub"), F.col(B).alias("o_b"), F.col(E).alias("o_e"), F.explode(mine).alias("x"))
        rest = F.filter("o_sub", lambda y: y["node_id"].startswith(F.concat(F.col("x.node_id"), F.lit("/")))) if deeper else F.array().cast(_SUB)
        df = df.select(
            *keep, "i_tree", F.col("x.node_id").alias("i_node"), F.col("x.parent_id").alias("i_parent"), F.col("x.name").alias("i_name"), F.col("x.value").alias("i_value"), F.col("x.pos").alias("i_pos"),
            F.greatest("x.b", "o_b").alias(B), F.least("x.e", "o_e").alias(E), rest.alias("i_sub"),
        )
        return Items(df.withColumn("i_sub", self._pruned(F.col("i_sub"))), items.doc, found, True)

    # -- predicates ------------------------------------------------------------------------

    def _predicates(self, items: Items, s: Step, frame: Frame) -> Items:
        for p in s.predicates:
            if isinstance(p, Literal) and isinstance(p.value, int):
                items = replace(items, df=self._nth(items.df, p.value, frame.keys))
            elif isinstance(p, Call) and p.name == "last":
                items = replace(items, df=self._nth(items.df, -1, frame.keys))
            else:
                items = self._holding(items, p, frame)
        return items

    def _nth(self, df: DataFrame, k: int, keys: list[str]) -> DataFrame:
        """The k-th of the siblings that are valid together, in document order; -1: the last."""
        group = [*keys, "i_tree", "i_parent"]
        order = [F.col("i_pos"), F.col("i_node")] if k > 0 else [F.desc("i_pos"), F.desc("i_node")]
        points = df.select(*group, F.explode(F.array(B, E)).alias("p_b")).distinct()
        pieces = points.withColumn("p_e", F.lead("p_b").over(Window.partitionBy(*group).orderBy("p_b"))).where(F.col("p_e").isNotNull())
        pieces = pieces.select(*[F.col(c).alias("p_" + c) for c in group], "p_b", "p_e")
        on = reduce(lambda a, b: a & b, [df[c] == F.col("p_" + c) for c in group])
        cut = df.join(pieces, on & (df[B] <= F.col("p_b")) & (df[E] >= F.col("p_e")))
        w = Window.partitionBy(*group, "p_b").orderBy(*order)
        chosen = cut.withColumn("nth", F.row_number().over(w)).where(F.col("nth") == abs(k))
        return chosen.withColumn(B, F.col("p_b")).withColumn(E, F.col("p_e")).select(*df.columns)

    def _holding(self, items: Items, p: Node, frame: Frame) -> Items:
        """Items while a test holds: compare a path from the item with a literal, or its existence."""
        negated = isinstance(p, Call) and p.name == "not"
        p = p.args[0] if negated else p
        p = p.args[0] if isinstance(p, Call) and p.name == "exists" else p
        if isinstance(p, Call) and p.name in ("position",):
            raise SlicingUnsupported("write a position as a number")
        if isinstance(p, Quantified):
            rest = p.test
            negate_inner = p.kind == "every"
            p = _prefixed(p.seq, p.var, rest)
            if negate_inner:
                p, negated = _negated(p), not negated
        target, op, value = (p, None, None) if isinstance(p, Path) else (p.left, p.op, p.right.value)
        base = items.df.withColumn("h_id", F.col("i_node"))
        found = self.path(target, replace(frame, keys=[*frame.keys, "h_id"]), replace(items, df=base)).df if target.steps else base
        if op is not None:
            left = F.col("i_value").try_cast("double") if isinstance(value, (int, float)) else F.col("i_value")
            test = {"=": left == value, "!=": left != value, "<": left < value, "<=": left <= value, ">": left > value, ">=": left >= value}[op]
            found = found.where(test)
        held = [*frame.keys, "h_id"]
        cover = coalesce_values(found, held)
        if negated:
            cover = _gaps(base, cover, held)
        cover = cover.select(*[F.col(c).alias("k_" + c) for c in held], B, E)
        on = reduce(lambda a, b: a & b, [base[c] == F.col("k_" + c) for c in held])
        return replace(items, df=self._meet(base, cover, on).select(*items.df.columns))

    # -- values ----------------------------------------------------------------------------

    def bind(self, f: For, frame: Frame) -> Frame:
        """The frame of a loop body: one iteration for each item and stretch of validity."""
        items = self.path(f.seq, frame) if isinstance(f.seq, Path) else self.nodes(f.seq, frame)
        if f.where is not None:
            items = self._where(items, f, frame)
        v = f.var
        columns = [F.col(f"i_{c}").alias(f"v_{v}_{c}") for c in ITEM] + ([F.col("i_sub").alias(f"v_{v}_sub")] if items.sub else [])
        keep = [c for c in items.df.columns if not c.startswith("i_")]
        alone = self._constant(replace(f, result=Literal(1)), frame)
        sides = [*(frame.sides or [frame]), self.bind(f, Frame(None))] if alone else []
        return Frame(items.df.select(*keep, *columns), [*frame.keys, f"v_{v}_node"], frame.vars | {v: (items.doc, items.names)}, frame.seqs, sides)

    def _cuts(self, tree: Node) -> bool:
        """Whether a let is cut on its items; whole slices are constant already, and numbers are put in place."""
        return isinstance(tree, Let) and not self.sliced and isinstance(tree.seq, (Path, SetOp))

    def bound(self, tree: Let, frame: Frame) -> Frame:
        """The iterations cut at the periods of a let's items: in each piece the variable is one constant sequence."""
        cut, keys = f"let{len(frame.keys)}_{tree.var}", frame.keys
        # Iterations and items are read for the points and for the pieces, and lets nest: each is worked out once.
        frame = replace(frame, df=settled(frame.df)) if keys else frame
        items = self.nodes(tree.seq, frame)
        rows = settled(items.df)
        if not keys:
            cp = settled(periods_between(with_domain_ends(endpoints(rows), self.domain)))
            pieces = cp.withColumnRenamed("cp_id", cut)
            df = slice_rows(rows, cp).withColumnRenamed("cp_id", cut).join(pieces, cut)
        else:
            ends = lambda x: x.select(*keys, F.explode(F.array(B, E)).alias("p_b"))
            points = ends(frame.df).unionByName(ends(rows)).distinct()
            line = points.withColumn("p_e", F.lead("p_b").over(Window.partitionBy(*keys).orderBy("p_b"))).where(F.col("p_e").isNotNull())

            def within(x: DataFrame) -> DataFrame:
                met = x.join(line, keys).where((F.col(B) <= F.col("p_b")) & (F.col(E) >= F.col("p_e")))
                return met.withColumn(B, F.col("p_b")).withColumn(E, F.col("p_e")).withColumn(cut, F.col("p_b")).drop("p_b", "p_e")

            pieces, df = settled(within(frame.df)), settled(within(rows))
        self.counts["let cuts"] = self.counts.get("let cuts", 0) + 1
        if items.sub:
            df = df.withColumn("i_sub", self._pruned(F.col("i_sub")))
        return Frame(pieces, [*keys, cut], frame.vars, frame.seqs | {tree.var: (replace(items, df=df), [*keys, cut])})

    def _constant(self, tree: Node, frame: Frame) -> bool:
        """Whether an expression reads documents alone, so that it is the same in every iteration."""
        return bool(frame.keys) and any(isinstance(n, Doc) for n in tree.walk()) and not free_variables(tree) and not (isinstance(tree, Path) and isinstance(tree.source, Here))

    def _spread(self, line: DataFrame, frame: Frame) -> DataFrame:
        """One time line for all iterations, within the time of each."""
        return self._met(frame.df.select(*frame.keys, B, E), settled(line)).select(*frame.keys, "val", B, E)

    def _where(self, items: Items, f: For, frame: Frame) -> Items:
        return self._holding(items, _relative(f.where, f.var), frame)

    def values(self, tree: Node, frame: Frame) -> tuple[DataFrame, list[str]]:
        """A sequence of numbers within the frame -> rows (keys, val, time), and the frame's keys."""
        if isinstance(tree, For):
            inner = self.bind(tree, frame)
            return self.values(tree.result, inner)
        if self._cuts(tree):
            return self.values(tree.result, self.bound(tree, frame))
        if isinstance(tree, Let):
            return self.values(_let_in(tree), frame)
        if isinstance(tree, (Path, SetOp)):
            items = self.nodes(tree, frame)
            return items.df.select(*frame.keys, F.col("i_value").try_cast("double").alias("val"), *self.time), frame.keys
        if isinstance(tree, Call) and tree.name == "sequence":
            parts = [self.values(a, frame)[0].select(*frame.keys, F.col("val").cast("double").alias("val"), *self.time) for a in tree.args]
            return reduce(DataFrame.unionByName, parts), frame.keys
        if isinstance(tree, Call) and tree.name == "distinct-values":
            items = self.items(tree.args[0], frame)
            found = items.df.select(*frame.keys, F.col("i_value").alias("val"), *self.time).where("val is not null")
            return coalesce_values(found, [*frame.keys, "val"]), frame.keys
        return self.single(tree, frame)

    def _totals(self, tree: Node, frame: Frame, keys: list[str], counting: bool) -> DataFrame:
        """A sequence of numbers -> rows (keys, val, n, time): sum and number of values, which add up over rows valid together."""
        reads = free_variables(tree)
        at = next((k for k, side in enumerate(frame.sides) if reads <= {*side.vars, *side.seqs}), None)
        if at is not None:
            return self._multiplied(tree, frame, at, keys, counting)
        if isinstance(tree, For):
            return self._totals(tree.result, self.bind(tree, frame), keys, counting)
        val = F.lit(1) if counting else F.col("val")
        return self.values(tree, frame)[0].select(*keys, val.alias("val"), F.lit(1).alias("n"), *self.time)

    def _multiplied(self, tree: Node, frame: Frame, at: int, keys: list[str], counting: bool) -> DataFrame:
        """Totals of a sequence that one side of the frame gives, as often as the others have iterations.

        The keys are those of an iteration around all sides, which the first side goes on from.
        """
        changes, often = [], [f"n{k}" for k in range(len(frame.sides)) if k != at]
        for k, side in enumerate(frame.sides):
            own = keys if k == 0 else []
            if k == at:
                rows = self._totals(tree, side, own, counting)
                columns = {"val": F.coalesce("val", F.lit(0)), "n": F.col("n")}
            else:
                rows, columns = side.df, {f"n{k}": F.lit(1)}
            changes.append((self._changes(rows, own, columns), own, list(columns)))
        lines = [changes[:1], changes[1:]] if keys else [changes]
        met = []
        for line in lines:
            columns = [c for _, _, own in line for c in own]
            each = [d.select(*own, "t", *[F.col(c) if c in mine else F.lit(0).alias(c) for c in columns]) for d, own, mine in line]
            swept = self._swept(reduce(DataFrame.unionByName, each), line[0][1], columns)
            met.append(swept.where(reduce(lambda a, b: a & b, [F.col(c) > 0 for c in columns if c != "val"])))
        times = reduce(lambda a, b: a * b, [F.col(c) for c in often])
        return reduce(self._met, met).select(*keys, (F.col("val") * times).alias("val"), (F.col("n") * times).alias("n"), *self.time)

    def _changes(self, rows: DataFrame, keys: list[str], columns: dict[str, Column]) -> DataFrame:
        """What a row adds at its begin and takes away at its end. Both come from one reading of it: a union would work its side out twice."""
        end = lambda at, sign: F.struct(F.col(at).alias("t"), *[(sign * v).alias(k) for k, v in columns.items()])
        return rows.select(*keys, F.explode(F.array(end(B, F.lit(1)), end(E, F.lit(-1)))).alias("d_")).select(*keys, "d_.*")

    def _swept(self, changes: DataFrame, keys: list[str], columns: list[str]) -> DataFrame:
        """Changes (keys, t, columns) -> running sums between points, for each key on its own."""
        if keys:
            return keyed_sweep(changes, keys, columns)
        once = changes.groupBy("t").agg(*[F.sum(c).alias(c) for c in columns])
        return prefix_sums(once, columns, block_of if self.sliced else minute_of)

    def _base(self, frame: Frame) -> DataFrame:
        """Time of the iterations themselves."""
        if frame.df is not None:
            return frame.df.select(*frame.keys, *self.time)
        return self._line() if self.sliced else self.domain.select(F.col("lo").alias(B), F.col("hi").alias(E))

    def _aligned(self, left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
        """Rows of both sides (val and other) that are of one iteration and valid together."""
        if not keys:  # two time lines, no longer than there are points: each is worked out once
            left, right = settled(left), settled(right)
        right = right.withColumnRenamed("val", "other")
        if not keys:
            return self._met(left, right)
        right = right.select(*[F.col(k).alias("k_" + k) for k in keys], "other", B, E)
        on = reduce(lambda a, b: a & b, [left[k] == F.col("k_" + k) for k in keys])
        return self._meet(left, right, on).select(*keys, "val", "other", *self.time)

    def truth(self, tree: Node, frame: Frame) -> DataFrame:
        """A test -> rows (keys, val, time) over all the time of every iteration."""
        if self._constant(tree, frame):
            return self._spread(self.truth(tree, Frame(None)), frame)
        if isinstance(tree, Logic):
            both = self._aligned(self.truth(tree.left, frame), self.truth(tree.right, frame), frame.keys)
            val, other = F.col("val"), F.col("other")
            return both.select(*frame.keys, (val & other if tree.op == "and" else val | other).alias("val"), *self.time)
        if isinstance(tree, Call) and tree.name == "not":
            return self.truth(tree.args[0], frame).withColumn("val", ~F.col("val"))
        if isinstance(tree, Call) and tree.name == "empty":
            return self.truth(Call("exists", tree.args), frame).withColumn("val", ~F.col("val"))
        if isinstance(tree, Quantified):
            test = tree.test if tree.kind == "some" else Call("not", (tree.test,))
            inner = self.bind(For(tree.var, tree.seq, Literal(1)), frame)
            some = self._aggregate("exists", self.truth(test, inner).where("val").withColumn("val", F.lit(1)).select(*frame.keys, "val", *self.time), frame)
            return some if tree.kind == "some" else some.withColumn("val", ~F.col("val"))
        if isinstance(tree, Compare):
            return self._aggregate("exists", self._compared(tree, frame).withColumn("val", F.lit(1)).select(*frame.keys, "val", *self.time), frame)
        if isinstance(tree, Call) and tree.name == "exists":
            tree = tree.args[0]
        if isinstance(tree, (Path, SetOp)):
            return self._aggregate("exists", self.nodes(tree, frame).df.select(*frame.keys, F.lit(1).alias("val"), *self.time), frame)
        raise SlicingUnsupported(f"no test {type(tree).__name__} {getattr(tree, 'name', '')}")

    def _compared(self, tree: Compare, frame: Frame) -> DataFrame:
        """Pairs of values for which a comparison holds."""
        test = lambda a, b: {"=": a == b, "!=": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[tree.op]
        if isinstance(tree.right, Literal):
            value = tree.right.value
            if isinstance(tree.left, Path):
                found = self.items(tree.left, frame).df.select(*frame.keys, F.col("i_value").alias("val"), *self.time)
                left = F.col("val").try_cast("double") if isinstance(value, (int, float)) else F.col("val")
                return found.where(test(left, F.lit(value)))
            return self.values(tree.left, frame)[0].where(test(F.col("val"), F.lit(value)))
        both = self._aligned(self.values(tree.left, frame)[0], self.values(tree.right, frame)[0], frame.keys)
        return both.where(test(F.col("val"), F.col("other")))

    def single(self, tree: Node, frame: Frame) -> tuple[DataFrame, list[str]]:
        """An expression of one value an iteration -> rows (keys, val, time)."""
        if self._constant(tree, frame):
            return self._spread(self.single(tree, Frame(None))[0], frame), frame.keys
        if self._cuts(tree):
            return self.single(tree.result, self.bound(tree, frame))[0].select(*frame.keys, "val", *self.time), frame.keys
        if isinstance(tree, Let):
            return self.single(_let_in(tree), frame)
        if isinstance(tree, Typeswitch):
            return self._switched(tree, frame), frame.keys
        if isinstance(tree, Literal):
            return self._base(frame).withColumn("val", F.lit(tree.value)).select(*frame.keys, "val", *self.time), frame.keys
        if isinstance(tree, (Compare, Logic, Quantified)) or isinstance(tree, Call) and tree.name == "not":
            return self.truth(tree, frame), frame.keys
        if isinstance(tree, Arith):
            both = self._aligned(self.single(tree.left, frame)[0], self.single(tree.right, frame)[0], frame.keys)
            a, b = F.col("val"), F.col("other")
            val = {"+": a + b, "-": a - b, "*": a * b, "div": F.try_divide(a, b), "mod": F.try_mod(a, b)}[tree.op]
            return both.select(*frame.keys, val.alias("val"), *self.time).where("val is not null"), frame.keys
        if isinstance(tree, If):
            # The test is read by both branches, the iterations by all three parts: each is worked out once.
            frame = frame if frame.df is None else replace(frame, df=settled(frame.df))
            test = settled(self.truth(tree.test, frame))
            parts = []
            for branch, holds in ((tree.then, F.col("other")), (tree.other, ~F.col("other"))):
                got = self.single(branch, frame)[0].withColumn("val", F.col("val").cast("double"))
                parts.append(self._aligned(got, test, frame.keys).where(holds).select(*frame.keys, "val", *self.time))
            return parts[0].unionByName(parts[1]), frame.keys
        if isinstance(tree, Call) and tree.name in ("string", "number", "name"):
            items = self.items(tree.args[0], frame)
            column = F.col("i_name") if tree.name == "name" else F.col("i_value")
            return items.df.select(*frame.keys, (column.try_cast("double") if tree.name == "number" else column).alias("val"), *self.time), frame.keys
        if isinstance(tree, Call) and tree.name in ("count", "sum", "avg", "empty", "exists"):
            if tree.name == "count" and isinstance(tree.args[0], (Path, SetOp)):
                parts = self.nodes(tree.args[0], frame).df.select(*frame.keys, F.lit(1).alias("val"), *self.time)
            elif tree.name == "count" and isinstance(tree.args[0], Call) and tree.args[0].name == "sequence":
                each = [self.items(a, frame).df if isinstance(a, Path) else self.values(a, frame)[0] for a in tree.args[0].args]
                parts = reduce(DataFrame.unionByName, [x.select(*frame.keys, F.lit(1).alias("val"), *self.time) for x in each])
            else:
                parts = self._totals(tree.args[0], replace(frame, sides=[]), frame.keys, tree.name in ("count", "empty", "exists"))
            return self._aggregate(tree.name, parts, frame), frame.keys
        if isinstance(tree, Call) and tree.name in ("min", "max"):
            parts, _ = self.values(tree.args[0], frame)
            return self._extreme(tree.name, parts, frame.keys), frame.keys
        raise SlicingUnsupported(f"no single value for {type(tree).__name__} {getattr(tree, 'name', '')}")

    def _switched(self, tree: Typeswitch, frame: Frame) -> DataFrame:
        """Each iteration by the branch that its item's name chooses."""
        v = tree.operand.source.name if isinstance(tree.operand, Path) and isinstance(tree.operand.source, Var) and not tree.operand.steps else None
        if v not in frame.vars:
            raise SlicingUnsupported("typeswitch takes the variable of a loop")
        doc, names = frame.vars[v]
        column, parts = F.col(f"v_{v}_name"), []
        first = {c.name: c.result for c in reversed(tree.cases)}  # of equal names the first counts
        for name, branch in [*first.items(), (None, tree.other)]:
            mine = [n for n in names if (n == name if name else n not in first)]
            chosen = replace(frame, df=frame.df.where(column.isin(*mine) if mine else F.lit(False)), vars=frame.vars | {v: (doc, mine)})
            parts.append(self.single(branch, chosen)[0].select(*frame.keys, F.col("val").cast("double").alias("val"), *self.time))
        return reduce(DataFrame.unionByName, parts)

    def _aggregate(self, name: str, parts: DataFrame, frame: Frame) -> DataFrame:
        """parts: rows (keys, val, time) of one value each, or with the number n of the values that val is the sum of."""
        keys, zero = frame.keys, name in ("count", "empty", "exists", "sum")
        self.counts["cuts"] = self.counts.get("cuts", 0) + 1
        n = F.col("n") if "n" in parts.columns else F.lit(1)
        deltas = self._changes(parts, keys, {"s": F.col("val"), "n": n, "alive": F.lit(0)})
        if zero:
            base = coalesce_values(frame.df, keys) if keys else self._base(Frame(None))
            deltas = deltas.unionByName(self._changes(base, keys, {"s": F.lit(0), "n": F.lit(0), "alive": F.lit(1)}))
        got = self._swept(deltas, keys, ["s", "n", "alive"])
        got = got.where(F.col("alive") > 0) if zero else got.where(F.col("n") > 0)
        val = {"count": F.col("n"), "sum": F.col("s"), "avg": F.col("s") / F.col("n"), "empty": (F.col("n") == 0), "exists": F.col("n") > 0}[name]
        return got.select(*keys, val.alias("val"), *self.time)

    def _extreme(self, name: str, parts: DataFrame, keys: list[str]) -> DataFrame:
        """min and max cannot be undone: pieces between the points of a key, then a plain aggregate."""
        agg = F.min("val") if name == "min" else F.max("val")
        if self.sliced and not keys:
            return self._apart(parts).groupBy("cp_id").agg(agg.alias("val")).select("val", F.col("cp_id").alias(B), (F.col("cp_id") + 1).alias(E))
        if not keys:
            parts = settled(parts)
            cp = settled(periods_between(endpoints(parts)))
            return slice_rows(parts, cp).groupBy("cp_id").agg(agg.alias("val")).join(cp, "cp_id").select("val", B, E)
        points = parts.select(*keys, F.explode(F.array(B, E)).alias("p_b")).distinct()
        pieces = points.withColumn("p_e", F.lead("p_b").over(Window.partitionBy(*keys).orderBy("p_b"))).where(F.col("p_e").isNotNull())
        cut = parts.join(pieces, keys).where((F.col(B) <= F.col("p_b")) & (F.col(E) >= F.col("p_e")))
        return cut.groupBy(*keys, "p_b", "p_e").agg(agg.alias("val")).select(*keys, "val", F.col("p_b").alias(B), F.col("p_e").alias(E))


_SUB = "array<struct<node_id:string,parent_id:string,name:string,value:string,pos:bigint,b:timestamp_ntz,e:timestamp_ntz>>"


def _relative(test: Node, name: str) -> Node:
    """A test on a loop variable as a test on the context item."""
    from strata_time.plans.syntax import substitute

    return substitute(test, {name: Path(Here(), ())})


def _let_in(tree: Let) -> Node:
    from strata_time.plans.syntax import substitute

    return substitute(tree.result, {tree.var: tree.seq})


def _prefixed(seq: Path, name: str, test: Node) -> Node:
    from strata_time.plans.syntax import substitute

    return substitute(test, {name: seq})


def _negated(test: Node) -> Node:
    if not isinstance(test, Compare):
        raise SlicingUnsupported("every takes a comparison")
    return replace(test, op={"=": "!=", "!=": "=", "<": ">=", "<=": ">", ">": "<=", ">=": "<"}[test.op])


def _gaps(base: DataFrame, cover: DataFrame, keys: list[str]) -> DataFrame:
    """Time of base that the (coalesced) cover leaves open, key by key."""
    whole = coalesce_values(base, keys)
    end = lambda at, w, c: F.struct(F.col(at).alias("t"), F.lit(w).alias("w"), F.lit(c).alias("c"))
    ends = lambda df, first, last: df.select(*keys, F.explode(F.array(first, last)).alias("d_")).select(*keys, "d_.*")
    deltas = ends(whole, end(B, 1, 0), end(E, -1, 0)).unionByName(ends(cover, end(B, 0, 1), end(E, 0, -1)))
    return keyed_sweep(deltas, keys, ["w", "c"]).where((F.col("w") > 0) & (F.col("c") == 0)).select(*keys, B, E)


__all__ = ["Evaluator", "Frame", "Items", "NODE", "Period", "instant", "names_of"]
