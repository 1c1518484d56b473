"""Named documents: element name -> rows of that element, plus which elements lie below which.

A row of a node table has ``tree_key``, ``node_id`` (the path of keys from the top, so that an
ancestor's id is a prefix), ``parent_id``, ``kind`` (elem or attr), ``name``, ``value``, ``pos``
(order among siblings) and its effective period. Elements are kept apart by name, as partitions
are: a query touches only the names it needs. A node without a stamp of its own has its parent's
period; at the top that is the whole time line, cut to the domain of the query.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strata_time.functions.periods import B, E
from strata_time.model.period import BOT, EOT, instant

NODE = ("tree_key", "node_id", "parent_id", "kind", "name", "value", "pos", B, E)


class Kept(dict):
    """Tables by name that are persisted when they are read through the document: every step reads
    them several times. What memory lacks goes to local disk, and what a lost executor held is
    computed again."""

    def __getitem__(self, name: str) -> DataFrame:
        t = self.once(name)
        return t if t.is_cached else t.persist()

    def once(self, name: str) -> DataFrame:
        """The table as it is, for a name that is read a single time."""
        return super().__getitem__(name)

    def items(self):
        return [(n, self[n]) for n in self]


@dataclass
class Document:
    name: str
    tables: dict[str, DataFrame]
    #: parent name -> child names; "" is the top.
    below: dict[str, tuple[str, ...]]
    #: names whose rows carry stamps of their own.
    stamped: tuple[str, ...] = ()
    attributes: tuple[str, ...] = ()
    #: names of elements above several trees: their rows have a tree key of their own.
    shared: tuple[str, ...] = ()

    def children(self, name: str) -> tuple[str, ...]:
        return self.below.get(name, ())

    def descendants(self, name: str) -> list[str]:
        out: list[str] = []
        for c in self.children(name):
            out += [c, *self.descendants(c)]
        return list(dict.fromkeys(out))

    def parents(self, name: str) -> list[str]:
        """Names that the element can lie below; none at the top."""
        return [p for p, cs in self.below.items() if p and name in cs]

    def ancestors(self, name: str) -> list[str]:
        """Names above on any way to the top, nearest first."""
        out: list[str] = []
        level = self.parents(name)
        while level:
            out += [n for n in level if n not in out]
            level = [p for n in level for p in self.parents(n)]
        return out

    def depths(self, names: list[str]) -> list[int]:
        """Levels at which nodes of these names can lie; 1 at the top."""
        found = {1} if any(n in self.children("") for n in names) else set()
        for p in {p for n in names for p in self.parents(n)}:
            found |= {d + 1 for d in self.depths([p])}
        return sorted(found)

    def stamps(self, name: str, again: bool) -> DataFrame:
        """Periods of a name. If no later step reads it ``again``, no other column of it is worked out or kept."""
        once = not again and isinstance(self.tables, Kept)
        return (self.tables.once(name) if once else self.tables[name]).select(B, E)

    def nodes(self, names=None) -> DataFrame:
        names = list(self.tables) if names is None else list(names)
        out = self.tables[names[0]].select(*NODE)
        for n in names[1:]:
            out = out.unionByName(self.tables[n].select(*NODE))
        return out


@dataclass
class Catalog:
    spark: SparkSession
    sf_dir: str
    _documents: dict[str, Document] = field(default_factory=dict)
    _makers: dict[str, Callable[["Catalog"], Document]] = field(default_factory=dict)
    default: str = "crm"

    def table(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.sf_dir}/{name}.parquet")

    def register(self, name: str, maker: Callable[["Catalog"], Document]) -> None:
        self._makers[name] = maker

    def document(self, name: str) -> Document:
        if name not in self._documents:
            if name not in self._makers:
                raise KeyError(f"no document {name}")
            made = self._makers[name](self)
            made.tables = Kept(made.tables)
            self._documents[name] = made
        return self._documents[name]

    def input(self) -> Document:
        return self.document(self.default)

    def names(self) -> list[str]:
        return sorted(self._makers)


def node(df: DataFrame, name: str, tree_key, key, parent_id=None, kind: str = "elem", value=None, pos=None, timed: bool = True) -> DataFrame:
    """Rows of one element from a relation; an untimed one keeps no period of its own."""
    own = F.concat(F.lit(name[0] + ":"), key.cast("string"))
    whole = (instant(BOT), instant(EOT))
    return df.select(
        tree_key.cast("long").alias("tree_key"),
        (own if parent_id is None else F.concat(parent_id, F.lit("/"), own)).alias("node_id"),
        (F.lit("") if parent_id is None else parent_id).alias("parent_id"),
        F.lit(kind).alias("kind"), F.lit(name).alias("name"),
        (F.lit(None) if value is None else value).cast("string").alias("value"),
        (F.lit(0) if pos is None else pos).cast("long").alias("pos"),
        (F.col(B) if timed else whole[0]).alias(B), (F.col(E) if timed else whole[1]).alias(E),
    )


def resolve_extents(children: DataFrame, parents: DataFrame) -> DataFrame:
    """Children whose period is null take their parent's; others are cut to it."""
    p = parents.select("tree_key", F.col("node_id").alias("parent_id"), F.col(B).alias("pb"), F.col(E).alias("pe"))
    joined = children.join(p, ["tree_key", "parent_id"])
    begin, end = F.greatest(F.coalesce(B, "pb"), "pb"), F.least(F.coalesce(E, "pe"), "pe")
    return joined.withColumn(B, begin).withColumn(E, end).where(F.col(B) < F.col(E)).select(*children.columns)


def check_containment(doc: Document) -> DataFrame:
    """Children that are valid outside every period of their parent, or beyond it."""
    out = None
    for parent, names in doc.below.items():
        for n in names:
            if not parent:
                continue
            p = doc.tables[parent].select("tree_key", F.col("node_id").alias("parent_id"), F.col(B).alias("pb"), F.col(E).alias("pe"))
            bad = doc.tables[n].join(p, ["tree_key", "parent_id"]).groupBy("name", "node_id", B, E).agg(F.max((F.col("pb") <= F.col(B)) & (F.col("pe") >= F.col(E))).alias("ok")).where(~F.col("ok")).drop("ok")
            out = bad if out is None else out.unionByName(bad)
    return out
