"""Distinct counts at every node of a time x place lattice, by rolling sketch states up.

Leaves hold one state per day and nation.  A query takes the stored node with
the fewest rows from which it can be rolled up, goes one edge at a time, and
keeps every node on the way.  The catalog (which nodes are stored, how many
rows) is the only thing the driver holds.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallygrid.functions.hashing import canonical_id
from tallygrid.operators.sketch import Method, Sketch, sketch
from tallygrid.sources.scratch import remove

#: Edges up.  Weeks straddle months and years, so they lead to ``all`` only.
TIME_UP = {"hour": ("day",), "day": ("month", "week"), "week": ("all",), "month": ("year",), "year": ("all",), "all": ()}
PLACE_UP = {"nation": ("region",), "region": ("all",), "event_type": ("all",), "all": ()}

Node = tuple[str, str]


def time_value(level: str, t: Column) -> Column:
    """The start of the period that holds a day; for ``all`` null."""
    if level == "all":
        return F.lit(None).cast("date")
    return F.date_trunc(level, t) if level == "hour" else F.date_trunc(level, t).cast("date")


def above(level: str, up: dict[str, tuple[str, ...]]) -> set[str]:
    return {level}.union(*(above(x, up) for x in up[level]))


def rolls_up(source: Node, target: Node) -> bool:
    return target[0] in above(source[0], TIME_UP) and target[1] in above(source[1], PLACE_UP)


def path(source: Node, target: Node) -> list[Node]:
    """Nodes after ``source``, one edge each: time first, whose steps shrink states most."""
    out, here = [], source
    while here != target:
        (t, p), want = here, target
        if t != want[0]:
            here = next(x for x in TIME_UP[t] if want[0] in above(x, TIME_UP)), p
        else:
            here = t, next(x for x in PLACE_UP[p] if want[1] in above(x, PLACE_UP))
        out.append(here)
    return out


@dataclass
class LatticeStore:
    """Sketch states of nodes as Parquet tables under ``root``; columns start, place and the method's state.

    A node's folder holds its last two versions, so that a reader of the one
    before is not cut off; ``reopen`` finds the nodes again from the folders.
    """

    root: str
    method: Method
    regions: DataFrame  # (nation, region): a dimension of fixed size
    leaf: Node = ("day", "nation")
    rows: dict[Node, int] = field(default_factory=dict)
    version: dict[Node, int] = field(default_factory=dict)
    rolled: int = 0  # state rows read to answer queries, for the cost comparison
    hits: int = 0  # queries answered by a stored node as it is

    def _path(self, node: Node, version: int | None = None) -> str:
        return f"{self.root}/{node[0]}-{node[1]}/version={self.version.get(node, 0) if version is None else version}"

    def _write(self, node: Node, state: DataFrame) -> Sketch:
        self.version[node] = self.version.get(node, -1) + 1
        state.write.mode("overwrite").parquet(self._path(node))
        kept = state.sparkSession.read.schema(state.schema).parquet(self._path(node))
        self.rows[node] = kept.count()
        if self.version[node] > 1:
            remove(state.sparkSession, self._path(node, self.version[node] - 2))
        return Sketch(kept, ("start", "place"), self.method)

    @classmethod
    def reopen(cls, root: str, method: Method, regions: DataFrame, leaf: Node = ("day", "nation")) -> LatticeStore:
        """The store as its folders show it; a version without its marker of success does not count."""
        spark = regions.sparkSession
        store = cls(root, method, regions, leaf)
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
        files = path(root).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        for folder in files.listStatus(path(root)):
            node = tuple(folder.getPath().getName().split("-"))
            done = [x.getPath() for x in files.listStatus(folder.getPath()) if files.exists(path(x.getPath(), "_SUCCESS"))]
            store.version[node] = max(int(x.getName().split("=")[1]) for x in done)
            store.rows[node] = store.read(node).state.count()
        return store

    def read(self, node: Node) -> Sketch:
        spark = self.regions.sparkSession
        return Sketch(spark.read.parquet(self._path(node)), ("start", "place"), self.method)

    def _fresh(self, traffic: DataFrame, id_column: str) -> Sketch:
        placed = traffic.select(time_value(self.leaf[0], F.col("ts" if self.leaf[0] == "hour" else "day")).alias("start"), F.col(self.leaf[1]).alias("place"), id_column)
        return sketch(placed, id_column, self.method, ("start", "place"))

    def build_leaves(self, traffic: DataFrame, id_column: str = "id") -> Sketch:
        """``traffic`` has day (or ts, for leaves of an hour), the leaf's place and the id."""
        return self._write(self.leaf, self._fresh(traffic, id_column).state)

    def append(self, traffic: DataFrame, id_column: str = "id") -> None:
        """New rows: their own leaves are folded into the stored ones and into every cached node, nothing is rebuilt."""
        fresh = self._fresh(traffic, id_column)
        for node in list(self.rows):
            part, at = fresh, self.leaf
            for step in path(at, node):
                part, at = self.roll(part, at, step), step
            self._write(node, self.read(node).merge(part).state)

    def roll(self, source: Sketch, at: Node, to: Node) -> Sketch:
        """One edge up, from node ``at`` to node ``to``."""
        state = source.state
        if at[1] == "nation" and to[1] == "region":
            regions = F.broadcast(self.regions)  # a dimension of fixed size
            kept = [c for c in state.columns if c != "place"]
            state = state.join(regions, F.col("place") == F.col("nation"), "left").select(*kept, F.col("region").alias("place"))
        elif to[1] == "all" != at[1]:
            state = state.withColumn("place", F.lit(None).cast(state.schema["place"].dataType))
        if at[0] != to[0]:
            state = state.withColumn("start", time_value(to[0], F.col("start")))
        return Sketch(self.method.fold(state, ("start", "place")), ("start", "place"), self.method)

    def query(self, time_level: str, place_level: str) -> Sketch:
        """The node's states; everything on the path is kept for later queries."""
        target = (time_level, place_level)
        at = min((n for n in self.rows if rolls_up(n, target)), key=lambda n: self.rows[n])
        self.hits += at == target
        found = self.read(at)
        for step in path(at, target):
            self.rolled += self.rows[at]
            found = self._write(step, self.roll(found, at, step).state)
            at = step
        return found

    def query_from_leaves(self, time_level: str, place_level: str) -> Sketch:
        """The same without the cache: every query folds the leaves."""
        at = self.leaf
        found = self.read(at)
        self.rolled += self.rows[at]
        for step in path(at, (time_level, place_level)):
            found, at = self.roll(found, at, step), step
        return found


def all_nodes(traffic: DataFrame, id_column: str, method: Method, sets: Sequence[Sequence[str]], levels: Sequence[str]) -> DataFrame:
    """Every row updates every node it belongs to, by whatever method: one expanding aggregate over ``sets`` of level columns.

    node: the place of the set in ``sets``; a level that a node is not told by is null.
    """
    rows = traffic.select(*levels, canonical_id(id_column, how=method.id_how).alias("_e")).where("_e IS NOT NULL")
    kinds = {c: rows.schema[c].dataType for c in levels}
    nodes = F.array(
        *(F.struct(F.lit(k).alias("node"), *((F.col(c) if c in s else F.lit(None).cast(kinds[c])).alias(c) for c in levels)) for k, s in enumerate(sets))
    )
    by = ["node", *levels]
    expanded = rows.select("_e", F.explode(nodes).alias("x")).select("x.*", "_e")
    return method.estimate(method.fold(method.updates(expanded, F.col("_e"), by), by), by)


def exact_lattice(traffic: DataFrame, id_column: str, sets: Sequence[Sequence[str]], levels: Sequence[str]) -> DataFrame:
    """The exact cube: distinct ids at the same nodes."""
    return traffic.groupingSets([[F.col(c) for c in s] for s in sets], *levels).agg(
        F.countDistinct(id_column).alias("n"), F.grouping_id().alias("node")
    )


def sum_children(estimates: DataFrame, parent: Sequence[str]) -> DataFrame:
    """What must not be done: adding the children's counts, which counts travelling ids once per child."""
    return estimates.groupBy(*parent).agg(F.sum("estimate").alias("estimate"))


def intersection(a: Sketch, b: Sketch) -> DataFrame:
    """Ids in both, by inclusion and exclusion; sketches without groups."""
    union = a.merge(b).estimate().select(F.col("estimate").alias("u"))
    x, y = a.estimate().select(F.col("estimate").alias("x")), b.estimate().select(F.col("estimate").alias("y"))
    return x.join(y).join(union).select((F.col("x") + F.col("y") - F.col("u")).alias("estimate"))
