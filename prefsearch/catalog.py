"""Relations, foreign keys and the schema graph.

A catalog is metadata only: it stays on the driver and never grows with the data.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Relation:
    """name; key: SQL of the tuple's key (without the relation's name); texts: SQL of the searchable
    columns; table: the stored table, or None for one that `derive` makes."""

    name: str
    key: str
    texts: tuple[str, ...]
    table: str | None = None
    derive: Callable[[SparkSession, str], DataFrame] | None = None

    def load(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        if self.derive is not None:
            return self.derive(spark, sf_dir)
        return spark.read.parquet(f"{sf_dir}/{self.table or self.name}.parquet")


@dataclass(frozen=True)
class ForeignKey:
    """child.column refers to parent.key."""

    child: str
    column: str
    parent: str
    key: str

    @property
    def name(self) -> str:
        return f"{self.child}.{self.column}>{self.parent}"


@dataclass(frozen=True)
class Step:
    """One way to go on from a relation: `down` means the other end is the child (referencing) side."""

    fk: ForeignKey
    to: str
    down: bool


class SchemaGraph:
    """The undirected view of relations and foreign keys."""

    def __init__(self, relations: list[str], keys: list[ForeignKey]):
        self.relations, self.keys = list(relations), list(keys)
        unknown = {r for k in keys for r in (k.child, k.parent)} - set(relations)
        if unknown:
            raise ValueError(f"foreign keys name unknown relations: {sorted(unknown)}")
        self.steps: dict[str, list[Step]] = {r: [] for r in relations}
        for k in keys:
            self.steps[k.child].append(Step(k, k.parent, False))
            self.steps[k.parent].append(Step(k, k.child, True))

    def neighbors(self, relation: str) -> list[Step]:
        return self.steps[relation]


@dataclass
class Catalog:
    relations: dict[str, Relation]
    graph: SchemaGraph
    _held: dict[tuple[str, str], DataFrame] = field(default_factory=dict)

    def columns_of_keys(self, relation: str) -> list[str]:
        """Columns of a relation that joins need."""
        out = [k.column for k in self.graph.keys if k.child == relation] + [k.key for k in self.graph.keys if k.parent == relation]
        return sorted(set(out))


def _catalog(relations: list[Relation], keys: list[ForeignKey]) -> Catalog:
    return Catalog({r.name: r for r in relations}, SchemaGraph([r.name for r in relations], keys))


#: lineitem has no short key; whole cents make it unique.
LINEITEM_KEY = "concat_ws('/', l_orderkey, l_linenumber, l_partkey, l_suppkey, cast(round(l_extendedprice * 100) as bigint))"

RELATIONS = [
    Relation("region", "r_regionkey", ("r_name",)),
    Relation("nation", "n_nationkey", ("n_name",)),
    Relation("supplier", "s_suppkey", ("s_name",)),
    Relation("customer", "c_custkey", ("c_name", "c_mktsegment")),
    Relation("orders", "o_orderkey", ("o_orderstatus", "o_orderpriority", "cast(year(o_orderdate) as string)")),
    Relation("lineitem", LINEITEM_KEY, ("l_returnflag", "l_linestatus")),
    Relation("part", "p_partkey", ("p_name", "p_brand", "p_type")),
]
KEYS = [
    ForeignKey("lineitem", "l_orderkey", "orders", "o_orderkey"),
    ForeignKey("lineitem", "l_partkey", "part", "p_partkey"),
    ForeignKey("lineitem", "l_suppkey", "supplier", "s_suppkey"),
    ForeignKey("orders", "o_custkey", "customer", "c_custkey"),
    ForeignKey("customer", "c_nationkey", "nation", "n_nationkey"),
    ForeignKey("supplier", "s_nationkey", "nation", "n_nationkey"),
    ForeignKey("nation", "n_regionkey", "region", "r_regionkey"),
]


def trade() -> Catalog:
    """Orders, parts, customers and suppliers down to regions."""
    return _catalog(RELATIONS, KEYS)


def activity() -> Catalog:
    """trade() and the events of customers."""
    events = Relation("events", "event_id", ("event_type", "concat('k', get_json_object(props, '$.k'))"))
    return _catalog([*RELATIONS, events], [*KEYS, ForeignKey("events", "user_id", "customer", "c_custkey")])


def _distinct(table: str, column: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: spark.read.parquet(f"{sf_dir}/{table}.parquet").select(column).where(f"{column} IS NOT NULL").distinct()


def texts() -> Catalog:
    """Documents with labels, sources and languages; conversations; pages and benchmark items."""
    relations = [
        Relation("documents", "doc_id", ("text", "lang", "source")),
        Relation("labels", "doc_id", ("concat('quality', quality)", "concat('toxic', toxic)")),
        Relation("doc_source", "source", ("source",), derive=_distinct("documents", "source")),
        Relation("doc_lang", "lang", ("lang",), derive=_distinct("documents", "lang")),
        Relation("conversations", "concat_ws('/', conv_id, turn)", ("role", "text")),
        Relation("conversation", "conv_id", (), derive=_distinct("conversations", "conv_id")),
        Relation("pages", "page_id", ("url", r"regexp_replace(html, '<[^>]*>', ' ')")),
        Relation("benchmark", "item_id", ("text",)),
    ]
    keys = [
        ForeignKey("labels", "doc_id", "documents", "doc_id"),
        ForeignKey("documents", "source", "doc_source", "source"),
        ForeignKey("documents", "lang", "doc_lang", "lang"),
        ForeignKey("conversations", "conv_id", "conversation", "conv_id"),
    ]
    return _catalog(relations, keys)


def check_foreign_keys(spark: SparkSession, sf_dir: str, catalog: Catalog) -> DataFrame:
    """foreign_key, rows, orphans: one anti join per key; the parent's keys are distinct already."""
    out = None
    for k in catalog.graph.keys:
        child = catalog.relations[k.child].load(spark, sf_dir).select(F.col(k.column).alias("k"))
        parent = catalog.relations[k.parent].load(spark, sf_dir).select(F.col(k.key).alias("k"))
        orphans = child.where("k IS NOT NULL").join(parent, "k", "left_anti").agg(F.count(F.lit(1)).alias("orphans"))
        row = child.agg(F.count("k").alias("n_rows")).crossJoin(orphans).select(F.lit(k.name).alias("foreign_key"), "n_rows", "orphans")  # one row each
        out = row if out is None else out.unionByName(row)
    return out


def infer_foreign_keys(spark: SparkSession, sf_dir: str, tables: list[str]) -> list[ForeignKey]:
    """Keys by name suffix (x_partkey -> p_partkey) whose values are all found in the parent and
    whose parent column is unique."""
    frames = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in tables}
    found = []
    for child, cf in frames.items():
        for parent, pf in frames.items():
            key = pf.columns[0]
            suffix = key.partition("_")[2]
            if child == parent or not suffix.endswith("key"):
                continue
            for c in cf.columns:
                if c.partition("_")[2] != suffix:
                    continue
                unique = pf.agg((F.count(key) == F.count_distinct(key)).alias("u")).first().u
                if unique and not cf.where(F.col(c).isNotNull()).join(pf, cf[c] == pf[key], "left_anti").limit(1).count():
                    found.append(ForeignKey(child, c, parent, key))
    return found


def tid(relation: Relation) -> Column:
    return F.concat(F.lit(f"{relation.name}:"), F.expr(f"cast({relation.key} as string)"))
