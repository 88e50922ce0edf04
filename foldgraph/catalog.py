"""The property graph over the given tables: typed vertices, typed edges, and the same edges as SQL.

Every edge type is a DataFrame (src, dst, properties).  ``EDGES_SQL`` is a prefix of common table expressions that
define the same edges for a database; each oracle starts with it.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .storage import kept


@dataclass(frozen=True)
class VertexType:
    name: str
    table: str
    key: str


@dataclass(frozen=True)
class EdgeType:
    src: str
    label: str
    dst: str
    properties: tuple[str, ...] = ()


VERTICES = {v.name: v for v in (
    VertexType("Region", "region", "r_regionkey"), VertexType("Nation", "nation", "n_nationkey"), VertexType("Customer", "customer", "c_custkey"),
    VertexType("Supplier", "supplier", "s_suppkey"), VertexType("Part", "part", "p_partkey"), VertexType("Order", "orders", "o_orderkey"),
    VertexType("Event", "events", "event_id"), VertexType("Document", "documents", "doc_id"), VertexType("Page", "pages", "page_id"), VertexType("Vector", "embeddings", "vec_id"),
)}
EDGES = {e.label: e for e in (
    EdgeType("Nation", "IN_REGION", "Region"), EdgeType("Customer", "LIVES_IN", "Nation"), EdgeType("Supplier", "BASED_IN", "Nation"),
    EdgeType("Customer", "PLACED", "Order"), EdgeType("Order", "CONTAINS", "Part", ("eid", "qty", "price")), EdgeType("Order", "HAS_TAG", "Part"),
    EdgeType("Part", "OF_BRAND", "Brand"), EdgeType("Order", "REPLY_TO", "Order"), EdgeType("Order", "IN_THREAD", "Order"), EdgeType("Supplier", "CONTAINER_OF", "Order"),
    EdgeType("Supplier", "HAS_MEMBER", "Customer", ("joined",)), EdgeType("Customer", "LIKES", "Order", ("ts", "event_type")),
    EdgeType("Customer", "INTERESTED_IN", "Part"), EdgeType("Customer", "KNOWS", "Customer", ("since",)), EdgeType("Turn", "FOLLOWS", "Turn"),
    EdgeType("Customer", "PERFORMED", "Event", ("event_type",)), EdgeType("Page", "LINKS_TO", "Path"),
)}


def months(column):
    """A calendar month as one number."""
    return F.year(column) * 12 + F.month(column)


#: Edge types that take a shuffle to derive, and the tables they come from; they are stored on their first use.
DERIVED = {
    "HAS_TAG": ("lineitem",), "REPLY_TO": ("lineitem", "orders"), "IN_THREAD": ("lineitem", "orders"), "CONTAINER_OF": ("lineitem", "orders"), "HAS_MEMBER": ("lineitem", "orders"),
    "INTERESTED_IN": ("lineitem", "orders"), "KNOWS": ("lineitem", "orders"),
}


class Graph:
    """Lazily defined vertices and edges of one folder of tables.

    Edges that must be derived are written once in an application and read by all later graphs on the same tables.
    ``method`` is how workloads match their patterns: folded, or flat as the table-only baseline does.
    """

    def __init__(self, spark: SparkSession, sf_dir: str, method: str = "folded"):
        self.spark, self.dir, self.method = spark, sf_dir, method
        self._edges: dict[str, DataFrame] = {}
        self.notes: dict[str, str] = {}

    def table(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.dir}/{name}.parquet")

    def vertices(self, kind: str) -> DataFrame:
        """The table of a vertex type with its key as ``id``."""
        if kind == "Brand":
            return self.table("part").select(brand_of("p_brand").alias("id"), F.col("p_brand").alias("b_name")).distinct()
        v = VERTICES[kind]
        return self.table(v.table).withColumn("id", F.col(v.key).cast("long"))

    def edges(self, label: str) -> DataFrame:
        """Rows (src, dst, properties) of an edge type."""
        if label not in EDGES:
            raise KeyError(f"no edge type {label}; there are {', '.join(sorted(EDGES))}")
        if label not in self._edges:
            make = getattr(self, f"_{label.lower()}")
            self._edges[label] = kept(self.spark, self.dir, DERIVED[label], label, make) if label in DERIVED else make()
        return self._edges[label]

    def _pairs(self, name: str, src: str, dst: str, *more) -> DataFrame:
        return self.table(name).select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"), *more)

    def _in_region(self):
        return self._pairs("nation", "n_nationkey", "n_regionkey")

    def _lives_in(self):
        return self._pairs("customer", "c_custkey", "c_nationkey")

    def _based_in(self):
        return self._pairs("supplier", "s_suppkey", "s_nationkey")

    def _placed(self):
        return self._pairs("orders", "o_custkey", "o_orderkey")

    def _contains(self):
        # Edges of one order are numbered in the order of all their columns; the number and the order make the edge id.
        order = Window.partitionBy("l_orderkey").orderBy("l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")
        return self._pairs("lineitem", "l_orderkey", "l_partkey", (F.col("l_orderkey") * 1000 + F.row_number().over(order)).alias("eid"), F.col("l_quantity").alias("qty"), F.col("l_extendedprice").alias("price"))

    def _has_tag(self):
        return self._pairs("lineitem", "l_orderkey", "l_partkey").distinct()

    def _of_brand(self):
        return self.table("part").select(F.col("p_partkey").alias("src"), brand_of("p_brand").alias("dst"))

    @cached_property
    def anchors(self) -> DataFrame:
        """Of each order with lines the smallest (part, supplier), and the order's month."""
        least = self.table("lineitem").groupBy(F.col("l_orderkey").alias("o")).agg(F.min(F.struct("l_partkey", "l_suppkey")).alias("a"))
        month = self.table("orders").select(F.col("o_orderkey").alias("o"), months("o_orderdate").alias("month"))
        return least.join(month, "o").select("o", F.col("a.l_partkey").alias("part"), F.col("a.l_suppkey").alias("supp"), "month")

    def _reply_to(self):
        # The parent is the same for all orders of one part and month: the largest order of the part's month before.
        last = self.anchors.groupBy("part", "month").agg(F.max("o").alias("largest"))
        before = last.withColumn("dst", F.lag("largest").over(Window.partitionBy("part").orderBy("month"))).where("dst IS NOT NULL")
        return self.anchors.join(before.select("part", "month", "dst"), ["part", "month"]).select(F.col("o").alias("src"), "dst")

    def _in_thread(self):
        """Each order and the first order of its thread, itself if it answers none; stored by the search."""
        from .operators.traversal import thread_roots

        return thread_roots(self.edges("REPLY_TO"), self.vertices("Order").select("id")).select(F.col("id").alias("src"), F.col("root").alias("dst"))

    def _container_of(self):
        return self.anchors.join(self.edges("REPLY_TO").select(F.col("src").alias("o")), "o", "left_anti").select(F.col("supp").alias("src"), F.col("o").alias("dst"))

    def _lines(self):
        return self.table("lineitem").join(self.table("orders"), F.col("l_orderkey") == F.col("o_orderkey"))

    def _has_member(self):
        return self._lines().groupBy(F.col("l_suppkey").alias("src"), F.col("o_custkey").alias("dst")).agg(F.min("o_orderdate").alias("joined"))

    def _likes(self):
        return self._pairs("events", "user_id", "event_id", "ts", "event_type").withColumn("dst", F.floor(F.col("dst") / 4).cast("long"))

    def _interested_in(self):
        return self._lines().where("l_quantity >= 45").select(F.col("o_custkey").alias("src"), F.col("l_partkey").alias("dst")).distinct()

    def _knows(self):
        bought = self._lines().select(F.col("o_custkey").alias("c"), F.col("l_partkey").alias("p"), months("o_orderdate").alias("m")).distinct()
        a, b = bought.withColumnRenamed("c", "src"), bought.withColumnRenamed("c", "dst")
        return a.join(b, ["p", "m"]).where("src <> dst").groupBy("src", "dst").agg(F.min("m").alias("since"))

    def _follows(self):
        turns = self.table("conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("src"), "turn")
        return turns.where("turn > 0").select("src", (F.col("src") - 1).alias("dst"))

    def _performed(self):
        return self._pairs("events", "user_id", "event_id", "event_type")

    def _links_to(self):
        hrefs = F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))
        return self.table("pages").select(F.col("page_id").alias("src"), F.explode(hrefs).alias("dst"))


def brand_of(column: str):
    """The number in ``Brand#7``."""
    return F.regexp_extract(column, r"(\d+)", 1).cast("long")


EDGES_SQL = r"""WITH RECURSIVE
in_region AS (SELECT n_nationkey::BIGINT src, n_regionkey::BIGINT dst FROM nation),
lives_in AS (SELECT c_custkey src, c_nationkey::BIGINT dst FROM customer),
based_in AS (SELECT s_suppkey src, s_nationkey::BIGINT dst FROM supplier),
placed AS (SELECT o_custkey src, o_orderkey dst FROM orders),
contains AS (SELECT l_orderkey src, l_partkey dst, l_orderkey * 1000 + row_number() OVER (PARTITION BY l_orderkey ORDER BY l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) eid, l_quantity qty, l_extendedprice price FROM lineitem),
has_tag AS (SELECT DISTINCT l_orderkey src, l_partkey dst FROM lineitem),
of_brand AS (SELECT p_partkey src, regexp_extract(p_brand, '(\d+)', 1)::BIGINT dst FROM part),
anchors AS (SELECT o, a[1] part, a[2] supp, year(o_orderdate) * 12 + month(o_orderdate) m FROM (SELECT l_orderkey o, min([l_partkey, l_suppkey]) a FROM lineitem GROUP BY 1) JOIN orders ON o = o_orderkey),
month_last AS (SELECT part, m, lag(max(o)) OVER (PARTITION BY part ORDER BY m) dst FROM anchors GROUP BY part, m),
reply_to AS (SELECT o src, dst FROM anchors JOIN month_last USING (part, m) WHERE dst IS NOT NULL),
container_of AS (SELECT supp src, o dst FROM anchors WHERE o NOT IN (SELECT src FROM reply_to)),
lines AS (SELECT * FROM lineitem JOIN orders ON l_orderkey = o_orderkey),
has_member AS (SELECT l_suppkey src, o_custkey dst, min(o_orderdate) joined FROM lines GROUP BY 1, 2),
likes AS (SELECT user_id src, event_id // 4 dst, ts, event_type FROM events),
interested_in AS (SELECT DISTINCT o_custkey src, l_partkey dst FROM lines WHERE l_quantity >= 45),
bought AS (SELECT DISTINCT o_custkey c, l_partkey p, year(o_orderdate) * 12 + month(o_orderdate) m FROM lines),
knows AS (SELECT a.c src, b.c dst, min(m) since FROM bought a JOIN bought b USING (p, m) WHERE a.c <> b.c GROUP BY 1, 2),
follows AS (SELECT conv_id * 1000 + turn src, conv_id * 1000 + turn - 1 dst FROM conversations WHERE turn > 0),
performed AS (SELECT user_id src, event_id dst, event_type FROM events),
links_to AS (SELECT page_id src, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) dst FROM pages)
"""
