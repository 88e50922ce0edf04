"""Folded results: one table per level of a match, with the number of children implied by parent ids.

A node of the association tree is a table (rid, prid, columns, mult).  Row ids are stored, so they can't change when a
plan runs again.  Nothing is unfolded until rows are asked for: counts and grouped aggregates multiply sums of
children up the tree and join only the nodes whose columns they need.

A level may be shared: its rows hang on the value of the parent's column (``Node.link``) and not on each of the parent's
rows, so it is the edges themselves, however many matches lead to a vertex.  Where a column of a level above must stand
beside it, it gets rows for each row of its parent first.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..catalog import Graph
from ..storage import stored


class Node:
    def __init__(self, table: DataFrame, columns: list[str], parent: Node | None, link: str = "rid"):
        self.table, self.columns, self.parent, self.link = table, columns, parent, link

    def chain(self) -> list[Node]:
        """From the root to this node."""
        return [*(self.parent.chain() if self.parent else []), self]


def numbered(df: DataFrame) -> DataFrame:
    return stored(df.withColumn("rid", F.monotonically_increasing_id()))


class Folded:
    """A path if every node has one child, else a tree."""

    def __init__(self, graph: Graph, nodes: list[Node]):
        self.graph, self.nodes = graph, nodes

    @classmethod
    def start(cls, graph: Graph, kind: str, alias: str, where: Column | str | None = None, props: tuple[str, ...] = ()) -> Folded:
        """Level 0: the vertices of a type that satisfy a predicate; ``props`` are kept as alias_property."""
        found = graph.vertices(kind)
        found = found.where(where) if where is not None else found
        table = found.select(F.col("id").alias(alias), *[F.col(p).alias(f"{alias}_{p}") for p in props])
        return cls(graph, [Node(numbered(table.withColumns({"prid": F.lit(0).cast("long"), "mult": F.lit(1).cast("long")})), [alias, *[f"{alias}_{p}" for p in props]], None)])

    @classmethod
    def of(cls, graph: Graph, table: DataFrame, columns: list[str]) -> Folded:
        """Level 0 from given rows."""
        return cls(graph, [Node(numbered(table.select(*columns).withColumns({"prid": F.lit(0).cast("long"), "mult": F.lit(1).cast("long")})), columns, None)])

    def node(self, alias: str) -> Node:
        return next(n for n in self.nodes if alias in n.columns)

    def children(self, node: Node) -> list[Node]:
        return [n for n in self.nodes if n.parent is node]

    def _edges(self, edges: str | DataFrame, reverse: bool, alias: str, props: tuple[str, ...]) -> DataFrame:
        e = self.graph.edges(edges) if isinstance(edges, str) else edges
        src, dst = ("dst", "src") if reverse else ("src", "dst")
        return e.select(F.col(src).alias("_from"), F.col(dst).alias(alias), *[F.col(p).alias(f"{alias}_{p}") for p in props])

    def expand(self, frm: str, edges: str | DataFrame, alias: str, reverse: bool = False, optional: bool = False, props: tuple[str, ...] = (), where: Column | str | None = None, shared: bool = False) -> Folded:
        """A new level below the node that holds ``frm``; below an inner node this makes the path a tree.

        Optional: a row without neighbours gets one null child; a null row gets a null child, and else none.
        Shared: equal vertices of the parent have the same children, so the level is the edges, by vertex.
        """
        node, near = self.node(frm), self._edges(edges, reverse, alias, props)
        near = near.where(where) if where is not None else near
        names = [alias, *[f"{alias}_{p}" for p in props]]
        if shared and not optional:
            self.nodes.append(Node(near.select(F.col("_from").alias("prid"), *names, F.lit(1).cast("long").alias("mult")), names, node, frm))
            return self
        self._identify(node)
        table = node.table.select(F.col("rid").alias("prid"), F.col(frm).alias("_from")).join(near, "_from", "left" if optional else "inner")
        self.nodes.append(Node(numbered(table.select("prid", *names, F.lit(1).cast("long").alias("mult"))), names, node))
        return self

    def attach(self, frm: str, edges: str | DataFrame, alias: str, reverse: bool = False) -> Folded:
        """Along an edge with one target for each source: a new column of the same node."""
        node = self.node(frm)
        node.table = node.table.join(self._edges(edges, reverse, alias, ()).withColumnRenamed("_from", frm), frm)
        node.columns.append(alias)
        return self

    def fetch(self, alias: str, kind: str, props: tuple[str, ...]) -> Folded:
        """Vertex properties at the column's own level, before anything repeats them."""
        node = self.node(alias)
        found = self.graph.vertices(kind).select(F.col("id").alias(alias), *[F.col(p).alias(f"{alias}_{p}") for p in props])
        node.table = node.table.join(found, alias, "left")
        node.columns += [f"{alias}_{p}" for p in props]
        return self

    # Shared levels

    def _identify(self, node: Node) -> None:
        """Row ids for a shared level, which levels below it need unless they are shared too."""
        if "rid" not in node.table.columns:
            node.table = numbered(node.table.join(node.parent.table.select(F.col(node.link).alias("prid")), "prid", "left_semi"))

    def _own(self, node: Node) -> None:
        """A shared level gets rows for each row of its parent."""
        if node.link != "rid":
            self._identify(node.parent)
            up = node.parent.table.select(F.col("rid").alias("_up"), F.col(node.link).alias("prid"))
            self._repeat(node, node.table.join(up, "prid").drop("prid").withColumnRenamed("_up", "prid"))
            node.link = "rid"

    def _repeat(self, node: Node, rows: DataFrame) -> None:
        """``rows`` repeat those of the node: they are numbered anew, and what hangs on them is repeated along."""
        node.table = numbered(rows.withColumnRenamed("rid", "_old"))
        for child in [n for n in self.children(node) if n.link == "rid"]:
            up = node.table.select(F.col("_old").alias("prid"), F.col("rid").alias("_up"))
            self._repeat(child, child.table.join(up, "prid").drop("prid").withColumnRenamed("_up", "prid"))
        node.table = node.table.drop("_old")

    def _own_all(self) -> None:
        for n in sorted(self.nodes, key=lambda n: len(n.chain())):
            self._own(n)

    # Filters

    def where(self, condition: Column | str, *aliases: str) -> Folded:
        """Keeps what satisfies a predicate on columns of one node, of one chain, or of branches, which are merged first."""
        node = self._together(aliases)
        table, extra = self._aligned(node, aliases)
        node.table = table.where(condition).drop(*extra)
        return self

    def close_edge(self, u: str, edges: str | DataFrame, v: str, multiplicity: bool = False) -> Folded:
        """Keeps rows whose u and v are joined by an edge; parallel edges count once unless ``multiplicity``."""
        e = (self.graph.edges(edges) if isinstance(edges, str) else edges).select(F.col("src").alias(u), F.col("dst").alias(v))
        node = self._together((u, v))
        table, extra = self._aligned(node, (u, v))
        if multiplicity:
            many = e.groupBy(u, v).agg(F.count(F.lit(1)).alias("_n"))
            node.table = table.join(many, [u, v]).withColumn("mult", F.col("mult") * F.col("_n")).drop("_n", *extra)
        else:
            node.table = table.join(e, [u, v], "left_semi").drop(*extra)
        return self

    def forbid_edge(self, u: str, edges: str | DataFrame, v: str) -> Folded:
        """Keeps rows whose u and v are not joined; a null end is joined to nothing."""
        e = (self.graph.edges(edges) if isinstance(edges, str) else edges).select(F.col("src").alias(u), F.col("dst").alias(v))
        node = self._together((u, v))
        table, extra = self._aligned(node, (u, v))
        node.table = table.join(e, [u, v], "left_anti").drop(*extra)
        return self

    def _together(self, aliases) -> Node:
        """The deepest node of the aliases; branches below their common node are merged until they lie on one chain."""
        while True:
            nodes = list(dict.fromkeys(self.node(a) for a in aliases))
            deepest = max(nodes, key=lambda n: len(n.chain()))
            if all(n in deepest.chain() for n in nodes):
                return deepest
            stray = next(n for n in nodes if n not in deepest.chain())
            both = list(zip(deepest.chain(), stray.chain(), strict=False))
            a, b = next((x, y) for x, y in both if x is not y)
            self.contract(a)
            self.contract(b)
            self.merge_siblings(a, b)

    def _aligned(self, node: Node, aliases) -> tuple[DataFrame, list[str]]:
        """The node's table with columns of nodes above it, and the names of those."""
        if far := [a for a in aliases if a not in node.columns]:
            chain = node.chain()
            top = min(i for i, n in enumerate(chain) if any(a in n.columns for a in far))
            for n in chain[top + 1 :]:
                self._own(n)
            self._identify(chain[top])
        table, extra, up = node.table, [], node
        own = set(node.columns)
        if wanted := [a for a in aliases if a not in own]:
            table = table.withColumn("_up", F.col("prid"))
            while wanted:
                up = up.parent
                have = [c for c in up.columns if c in wanted]
                table = table.join(up.table.select(F.col("rid").alias("_up"), F.col("prid").alias("_next"), *have), "_up").drop("_up").withColumnRenamed("_next", "_up")
                extra += have
                wanted = [a for a in wanted if a not in have]
            extra.append("_up")
        return table, extra

    def align(self, column: str, to: str) -> DataFrame:
        """A column repeated down to the level of another: (rid, columns of that level, the column)."""
        self._identify(self.node(to))
        return self._aligned(self.node(to), (column,))[0].drop("_up", "mult")

    # Shapes

    def merge_siblings(self, a: Node, b: Node) -> Node:
        """One node for two leaves of one parent; its fan-out is the product of theirs."""
        self._own(a)
        self._own(b)
        right = b.table.select("prid", *b.columns, F.col("mult").alias("_m"))
        table = a.table.drop("rid").join(right, "prid").withColumn("mult", F.col("mult") * F.col("_m")).drop("_m")
        a.table, a.columns = numbered(table), [*a.columns, *b.columns]
        self.nodes.remove(b)
        return a

    def contract(self, node: Node) -> Node:
        """Everything below a node becomes part of it, deepest leaves first, siblings pair by pair."""
        below = self.children(node)
        if not below:
            return node
        for n in below:
            self._own(n)
            self.contract(n)
        one = reduce(self.merge_siblings, below)
        table = node.table.withColumnRenamed("mult", "_m").join(one.table.select(F.col("prid").alias("rid"), *one.columns, "mult"), "rid").withColumn("mult", F.col("mult") * F.col("_m")).drop("_m", "rid")
        node.table, node.columns = numbered(table), [*node.columns, *one.columns]
        self.nodes.remove(one)
        return node

    def push_down(self, alias: str, child: str) -> Folded:
        """A column moved to a node below; the tree stays."""
        node, to = self.node(alias), self.node(child)
        for n in [n for n in self.children(node) if n.link == alias]:
            self._own(n)
        to.table = self._aligned(to, (alias,))[0].drop("_up")
        to.columns.append(alias)
        node.columns.remove(alias)
        node.table = node.table.drop(alias)
        return self

    def select(self, *aliases: str) -> Folded:
        """Drops other columns; a leaf without columns becomes a count in its parent."""
        self._own_all()
        for n in self.nodes:
            n.columns = [c for c in n.columns if c in aliases]
            n.table = n.table.select("rid", "prid", "mult", *n.columns)
        while empty := next((n for n in self.nodes if not n.columns and n.parent and not self.children(n)), None):
            sums = empty.table.groupBy(F.col("prid").alias("rid")).agg(F.sum("mult").alias("_n"))
            up = empty.parent
            up.table = up.table.join(sums, "rid").withColumn("mult", F.col("mult") * F.col("_n")).drop("_n")
            self.nodes.remove(empty)
        return self

    def compact(self, alias: str) -> Folded:
        """Only ``alias`` is still needed: equal vertices become one row with the number of matches."""
        rows = self._rows([self.node(alias)]).groupBy(alias).agg(F.sum("_w").alias("mult"))
        return Folded(self.graph, [Node(numbered(rows.withColumn("prid", F.lit(0).cast("long"))), [alias], None)])

    # Results

    def _rows(self, needed: list[Node]) -> DataFrame:
        """The columns of the needed nodes and those above, a row each, with ``_w``: the matches that the row stands for."""
        span = {n for k in needed for n in k.chain()} or {self.nodes[0]}

        def weighed(node: Node) -> DataFrame:
            """The node's own rows, with the branches outside the span as a factor."""
            table = node.table.withColumnRenamed("mult", "_w")
            for child in self.children(node):
                if child not in span:
                    sums = weighed(child).groupBy(F.col("prid").alias(child.link)).agg(F.sum("_w").alias("_n"))
                    table = table.join(sums, child.link).withColumn("_w", F.col("_w") * F.col("_n")).drop("_n")
            return table

        def down(node: Node) -> DataFrame:
            table = weighed(node)
            for child in self.children(node):
                if child in span:
                    below = down(child).withColumnRenamed("_w", "_v").drop("rid").withColumnRenamed("prid", child.link)
                    table = table.join(below, child.link).withColumn("_w", F.col("_w") * F.col("_v")).drop("_v")
            return table

        return down(self.nodes[0]).drop("rid", "prid")

    def unfold(self, *aliases: str) -> DataFrame:
        """The matches as flat rows: all columns, or the given ones of all matches."""
        names = list(aliases) or [c for n in self.nodes for c in n.columns]
        rows = self._rows(list({self.node(a): 0 for a in names}))
        return rows.withColumn("_k", F.explode(F.sequence(F.lit(1).cast("long"), "_w"))).select(*names)

    def count(self) -> DataFrame:
        """One row, n: how many matches there are."""
        return self._rows([]).agg(F.coalesce(F.sum("_w"), F.lit(0)).cast("long").alias("n"))

    def aggregate(self, keys: list[str], **how: tuple[str, str | None]) -> DataFrame:
        """Grouped aggregates, name=(function, alias): count, sum, avg, min, max, count_distinct.

        Branches that hold neither keys nor aggregated columns stay counts.
        """
        used = [*keys, *[a for _, a in how.values() if a]]
        rows = self._rows(list({self.node(a): 0 for a in used}))
        made = {
            "count": lambda a: F.sum("_w").cast("long"), "sum": lambda a: F.sum(F.col(a) * F.col("_w")), "avg": lambda a: F.sum(F.col(a) * F.col("_w")) / F.sum(F.when(F.col(a).isNotNull(), F.col("_w"))),
            "min": F.min, "max": F.max, "count_distinct": F.count_distinct,
        }
        return rows.groupBy(*keys).agg(*[made[f](a).alias(name) for name, (f, a) in how.items()])

    def fan_outs(self, alias: str) -> DataFrame:
        """(rid, mult): the leaves below each row of a node, all levels in one; zero where there are none."""
        self._own_all()
        node = self.node(alias)
        below = self.children(node)
        out = node.table.select("rid", F.lit(1).cast("long").alias("mult"))
        for child in below:
            deeper = self.fan_outs(child.columns[0])
            sums = child.table.select("rid", "prid").join(deeper, "rid").groupBy(F.col("prid").alias("rid")).agg(F.sum("mult").alias("_n"))
            out = out.join(sums, "rid", "left").select("rid", (F.col("mult") * F.coalesce("_n", F.lit(0))).alias("mult"))
        return out

    def levels(self) -> list[tuple[str, int, int]]:
        """(first column, columns, rows) of every node; of a shared one, those that hang on a row of its parent."""

        def own(n: Node) -> DataFrame:
            return n.table if n.link == "rid" else n.table.join(own(n.parent).select(F.col(n.link).alias("prid")), "prid", "left_semi")

        return [(n.columns[0] if n.columns else "", len(n.columns), own(n).count()) for n in self.nodes]

    def cells(self) -> int:
        """Stored numbers: the columns of all levels."""
        return sum(k * rows for _, k, rows in self.levels())

    def explain_fold(self) -> str:
        def show(n: Node, depth: int) -> list[str]:
            return ["  " * depth + ", ".join(n.columns), *[line for c in self.children(n) for line in show(c, depth + 1)]]

        return "\n".join(show(self.nodes[0], 0))


def reduce_fanouts(vectors: list[DataFrame]) -> DataFrame:
    """Several consecutive fan-out vectors (pos, val) as one of the first one's length: leaves below each top element.

    The children of element i of one vector are the next val[i] elements of the following one.
    """
    from .vec import prefix_sum

    below = vectors[-1]
    for up in reversed(vectors[:-1]):
        ends = prefix_sum(up).select("pos", F.col("val").alias("stop"))
        own = up.join(ends, "pos").where("val > 0").select("pos", F.explode(F.sequence(F.col("stop") - F.col("val"), F.col("stop") - 1)).alias("child"))
        sums = own.join(below.select(F.col("pos").alias("child"), "val"), "child").groupBy("pos").agg(F.sum("val").alias("_n"))
        below = up.select("pos").join(sums, "pos", "left").select("pos", F.coalesce("_n", F.lit(0)).cast("long").alias("val"))
    return below


def sibling_repeat(left: DataFrame, right: DataFrame) -> DataFrame:
    """Of two siblings (prid, ord, id) the left one, each element as often as the right cluster is long: (prid, i, j, id)."""
    return left.select("prid", F.col("ord").alias("i"), "id").join(right.select("prid", F.col("ord").alias("j")), "prid")


def sibling_cycle(left: DataFrame, right: DataFrame) -> DataFrame:
    """Of two siblings the right one, each cluster whole, as often as the left one is long: (prid, i, j, id)."""
    return right.select("prid", F.col("ord").alias("j"), "id").join(left.select("prid", F.col("ord").alias("i")), "prid").select("prid", "i", "j", "id")

