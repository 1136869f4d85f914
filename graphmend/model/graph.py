"""Property graph over columnar tables: one DataFrame per vertex label, edges as foreign-key columns."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession, functions as F


@dataclass(frozen=True)
class EdgeSpec:
    """An edge label: rows of `source` point with `column` at the id of a vertex of `target`."""

    label: str
    source: str
    column: str
    target: str


@dataclass(frozen=True)
class VertexSpec:
    """Where the vertices of a label come from: a table, the columns (or expressions) of its id, and a prefix its columns share."""

    label: str
    table: str
    key: tuple[str, ...]
    prefix: str = ""
    derived: dict[str, str] = field(default_factory=dict)  # attribute name -> SQL expression

    def __hash__(self) -> int:
        return hash(self.label)


@dataclass(frozen=True)
class PropertyGraph:
    """Vertices by label (column vid is the id, the rest are attributes) and edge labels.

    An attribute that a vertex lacks is NULL; labels keep their own columns, so scans stay
    pruned.  Nothing is read before an action.
    """

    vertices: dict[str, DataFrame]
    edges: dict[str, EdgeSpec]

    def table(self, label: str) -> DataFrame:
        return self.vertices[label]

    def attribute(self, label: str, name: str) -> str:
        """The column of an attribute, given with or without the table's prefix."""
        columns = self.vertices[label].columns
        if name == "id":
            return "vid"
        if name in columns:
            return name
        found = [c for c in columns if c.partition("_")[2] == name]
        if len(found) != 1:
            raise KeyError(f"{label} has no attribute {name}")
        return found[0]

    def edge_frame(self, label: str) -> DataFrame:
        """The edge list (src, dst) of one edge label; absent ends make no edge."""
        e = self.edges[label]
        return self.vertices[e.source].select(F.col("vid").alias("src"), F.col(e.column).alias("dst")).where("dst is not null")

    def with_label(self, label: str, frame: DataFrame) -> PropertyGraph:
        return replace(self, vertices=self.vertices | {label: frame})


#: Trade graph over the given tables.
VERTICES = [
    VertexSpec("region", "region", ("r_regionkey",), "r_"),
    VertexSpec("nation", "nation", ("n_nationkey",), "n_"),
    VertexSpec("customer", "customer", ("c_custkey",), "c_"),
    VertexSpec("supplier", "supplier", ("s_suppkey",), "s_"),
    VertexSpec("part", "part", ("p_partkey",), "p_"),
    VertexSpec("orders", "orders", ("o_orderkey",), "o_"),
    VertexSpec("lineitem", "lineitem", ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "cast(floor(l_extendedprice * 100) as bigint)"), "l_"),
    VertexSpec("events", "events", ("event_id",)),
    VertexSpec("documents", "documents", ("doc_id",), derived={"tokens": "array_distinct(regexp_extract_all(lower(text), '[a-zà-ÿ]+', 0))", "n_words": "size(tokens)"}),
    VertexSpec("labels", "labels", ("doc_id",)),
    VertexSpec("pages", "pages", ("page_id",), derived={
        "title": "regexp_extract(html, '<title>([^<]*)</title>', 1)", "page_lang": "regexp_extract(html, '<html lang=\"([^\"]*)\"', 1)",
        "host": "regexp_extract(url, '://([^/?#]*)', 1)"}),
    VertexSpec("benchmark", "benchmark", ("item_id",)),
    VertexSpec("embeddings", "embeddings", ("vec_id",)),
    VertexSpec("conversations", "conversations", ("conv_id", "turn")),
]
EDGES = [
    EdgeSpec("placed_by", "orders", "o_custkey", "customer"),
    EdgeSpec("in_order", "lineitem", "l_orderkey", "orders"),
    EdgeSpec("of_part", "lineitem", "l_partkey", "part"),
    EdgeSpec("from_supplier", "lineitem", "l_suppkey", "supplier"),
    EdgeSpec("customer_nation", "customer", "c_nationkey", "nation"),
    EdgeSpec("supplier_nation", "supplier", "s_nationkey", "nation"),
    EdgeSpec("in_region", "nation", "n_regionkey", "region"),
    EdgeSpec("labelled", "labels", "doc_id", "documents"),
]


def vid_of(spec: VertexSpec) -> Column:
    """The id of a vertex: the key column itself, or the key columns joined by a dash."""
    if len(spec.key) == 1:
        return F.col(spec.key[0])
    return F.concat_ws("-", *[F.expr(k).cast("string") for k in spec.key])


def from_tables(spark: SparkSession, sf_dir: str, labels: list[str] | None = None) -> PropertyGraph:
    """Relational tables as a property graph: rows are vertices, foreign keys are edges."""
    found = {}
    for spec in VERTICES:
        if labels is None or spec.label in labels:
            base = spark.read.parquet(f"{sf_dir}/{spec.table}.parquet")
            frame = base.select(vid_of(spec).alias("vid"), "*")
            for attribute, expression in spec.derived.items():  # one may build on those before it
                frame = frame.withColumn(attribute, F.expr(expression))
            found[spec.label] = frame
    return PropertyGraph(found, {e.label: e for e in EDGES if e.source in found and e.target in found})


def sample_graph(graph: PropertyGraph, percent: int, label: str) -> PropertyGraph:
    """The graph with a deterministic share of the centres of one label; their arms stay whole."""
    kept = graph.table(label).where(F.pmod(F.col("vid").cast("long") * 7919 + 13, F.lit(100)) < percent)
    return graph.with_label(label, kept)
