"""Breadth-first search as a level loop over DataFrames.

All methods share one loop. A level expands the frontier along the edges, keeps
targets not seen before, and gives each one parent. Methods differ in what comes
before the level's exchange of candidates:

* ``plain``: nothing; targets meet at their home, then miss the visited set.
* ``bitmap``: a test of the target's bit in the packed visited set, before the
  exchange while the bitmap is small enough to broadcast (``check_first``), else
  at the target's home; or after the claim.
* ``owner``: edges inside an owner's block are claimed where they are; cut edges
  travel as (child, parent) tuples through a channel, combined or batched, and are
  checked by the receiver (or by the sender as well).

Every vertex has a home, a partition number: its owner, or its id modulo the
number of partitions. Edges are placed once at their source's home, sorted, and
never move or are sorted again; the frontier, the visited set and the bits are at
home as well, so joins with them need no exchange. Candidates are combined where
they arise and exchanged once, which also places the new vertices (``owner``
exchanges those once more, as they come from two sides). The edges of hubs, sources
that fill more than half a partition, are placed at their targets' homes instead:
a hub's frontier row is broadcast, at most two rows a partition, and its candidates
need no exchange. Every level is checkpointed, so a lost executor costs one level
and plans keep their size. The loop ends when no instance has a frontier left
anywhere. With ``min`` parents every method gives the same tree; a root's parent
is null, since 0 is a vertex.
"""

from __future__ import annotations

import contextlib
import io
import re
import time
from dataclasses import dataclass, field
from functools import reduce
from weakref import WeakKeyDictionary

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from frontier.operators import bitmap as bits
from frontier.operators.owner import batched, owner_of, unbatched
from frontier.operators.spooled import search_in_task
from frontier.plans.session import loop_settings, partitions
from frontier.schema import BadGraph, as_edges

COMPACT_EVERY = 12
LEAST_HUB = 10_000
#: From this level on a search whose frontier is a small share of the vertices is
#: finished in one task, if the graph goes into it: its edges on disk, 40 bytes a
#: vertex in memory. Beyond that the loop goes on level by level.
DEEP_LEVELS, DEEP_SHARE = 12, 32
TASK_EDGES, TASK_VERTICES = 200_000_000, 20_000_000
PARENT_RULES = ("min", "max", "any", "local_first")
METHODS = ("plain", "bitmap", "owner")


@dataclass(frozen=True)
class Options:
    method: str = "plain"
    parent_rule: str = "min"
    max_level: int | None = None
    target: int | None = None
    check_first: bool = True
    bitmap: str = "auto"
    owners: int = 1
    owner_fn: str = "block"
    combine: bool = True
    batch: int | None = None
    force_channels: bool = False
    check_remote: bool = False
    shared_graph: bool = False
    track_root: bool = False
    count_exchanges: bool = False

    def __post_init__(self) -> None:
        if self.parent_rule not in PARENT_RULES or self.method not in METHODS or self.bitmap not in ("auto", "broadcast", "partitioned"):
            raise BadGraph("no such parent rule, method or kind of bitmap")


@dataclass
class BfsResult:
    """``tree`` has (graph_id, v, level, parent[, root]); ``claims`` the number of
    vertices found per level."""

    tree: DataFrame
    claims: list[int]
    seconds: float
    method: str
    n: int
    observed: list[dict] = field(default_factory=list)

    @property
    def depth(self) -> int:
        return len(self.claims) - 1

    def dense(self, vertices: DataFrame) -> DataFrame:
        """Every vertex, level and parent null where it wasn't reached."""
        own = self.tree.drop("graph_id")
        return vertices.select("v").join(own, "v", "left").withColumn("reached", F.col("level").isNotNull())


@dataclass(frozen=True)
class Placing:
    """How vertices have homes: ``by`` cyclic, block or hash over ``homes`` partitions."""

    n: int
    homes: int
    by: str

    def home(self, v: str | Column) -> Column:
        v = F.col(v) if isinstance(v, str) else v
        return F.pmod(v, F.lit(self.homes)).cast("int") if self.by == "cyclic" else owner_of(v, self.n, self.homes, self.by)

    def local(self, v: str | Column) -> Column:
        """The number of a vertex at home, dense for cyclic homes."""
        v = F.col(v) if isinstance(v, str) else v
        return F.floor(v / self.homes) if self.by == "cyclic" else v


@dataclass(frozen=True)
class Placed:
    """Edges at their sources' homes; those of hubs at their targets' homes; and
    for owners the edges inside blocks apart from those between them."""

    placing: Placing
    edges: DataFrame
    cut: DataFrame | None
    hubs: DataFrame | None
    hub_list: DataFrame | None
    m: int = 0


_PLACED: WeakKeyDictionary[DataFrame, Placed] = WeakKeyDictionary()
_SOURCED = ("source", "graph_id", "src", "dst")


def facts_of(edges: DataFrame) -> tuple[int, int]:
    """(largest id and one, edges); BadGraph for null or negative ids."""
    bad = F.col("src").isNull() | F.col("dst").isNull() | (F.col("src") < 0) | (F.col("dst") < 0) | F.col("graph_id").isNull()
    row = edges.agg(F.max(F.greatest("src", "dst")).alias("top"), F.count("*").alias("m"), F.count_if(bad).alias("bad")).first()
    if row["bad"]:
        raise BadGraph(f"{row['bad']} edges have null or negative ids")
    return (row["top"] or 0) + 1, row["m"]


def _at_home(df: DataFrame, placing: Placing, vertex: str, name: str = "home") -> DataFrame:
    return df.withColumn(name, placing.home(vertex)).repartitionById(placing.homes, name)


def _place(own: DataFrame, placing: Placing, m: int, hub_degree: int | None = None, channels_only: bool = False) -> Placed:
    """``own`` has (graph_id, src, dst); ``channels_only`` counts all edges as cut."""
    spark = own.sparkSession
    most = hub_degree or max(LEAST_HUB, m // (2 * placing.homes))
    busy = own.groupBy("graph_id", "src").agg(F.count("*").alias("degree")).where(F.col("degree") > most)
    hubs = [(r["graph_id"], r["src"]) for r in busy.select("graph_id", "src").collect()] if m > most else []
    at_targets = listed = None
    if hubs:
        # At most m / most pairs, two a partition.
        listed = spark.createDataFrame(hubs, "graph_id long, src long")
        at_targets = _at_home(own.join(F.broadcast(listed), ["graph_id", "src"], "left_semi"), placing, "dst").select("home", "graph_id", "src", "dst").checkpoint()
        own = own.join(F.broadcast(listed), ["graph_id", "src"], "left_anti")
    own = _at_home(own, placing, "src", "source").select(*_SOURCED).sortWithinPartitions("source", "graph_id", "src")
    if placing.by == "cyclic" and not channels_only:
        return Placed(placing, own.checkpoint(), None, at_targets, listed, m)
    inside = F.lit(False) if channels_only else placing.home("dst") == F.col("source")
    return Placed(placing, own.where(inside).checkpoint(), own.where(~inside).checkpoint(), at_targets, listed)


def placed(edges: DataFrame, *, parts: int | None = None, dedup: bool = True, hub_degree: int | None = None) -> DataFrame:
    """Edges where the loop wants them, written once. BadGraph for null or
    negative ids. Without ``dedup`` edges are different already, and best written
    down, since they are read several times. Sources of more than ``hub_degree`` edges are hubs."""
    spark = edges.sparkSession
    with loop_settings(spark):
        own = as_edges(edges)
        # What makes the edges, a join, a generator, a comparison of vectors, runs once.
        own = own.dropDuplicates(["graph_id", "src", "dst"]).checkpoint() if dedup else own
        n, m = facts_of(own)
        # A constant graph number would be folded into the partitioning and hide it.
        own = own.select(F.col("graph_id").bitwiseOR(F.col("src").bitwiseAND(F.lit(0).cast("long"))).alias("graph_id"), "src", "dst")
        found = _place(own, Placing(n, parts or partitions(spark), "cyclic"), m, hub_degree)
        frame = found.edges.select("graph_id", "src", "dst")
        frame = frame if found.hubs is None else frame.unionByName(found.hubs.select("graph_id", "src", "dst"))
    _PLACED[frame] = found
    return frame


def size_of(edges: DataFrame) -> int:
    """One more than the largest id."""
    return _PLACED[edges].placing.n if edges in _PLACED else (edges.agg(F.max(F.greatest("src", "dst"))).first()[0] or 0) + 1


def exchanges_in(df: DataFrame) -> int:
    """Exchanges of rows in the physical plan, broadcasts aside."""
    with contextlib.redirect_stdout(io.StringIO()) as text:
        df.explain()
    return len(re.findall(r"(?<!Broadcast)(?<!Reused)Exchange (?:hash|range|round|shuffle|Single)", text.getvalue()))


def search(edges: DataFrame, roots: DataFrame | int, options: Options = Options(), *, prepared: bool = False, n: int | None = None) -> BfsResult:
    """Search from each row (graph_id, v) of ``roots``, or from one vertex of
    graph 0. ``prepared`` edges come from ``placed``; a search by owners places
    them anew. A root that no edge knows is a tree of its own. Null or negative ids
    in edges or roots raise BadGraph; empty edges give the roots alone."""
    spark = edges.sparkSession
    if not prepared or edges not in _PLACED:
        edges = placed(edges)
    own = _PLACED[edges]
    n = max(own.placing.n, n or 0)
    with loop_settings(spark):
        if options.method == "owner" and (options.owners > 1 or options.force_channels):
            m = edges.count() if own.hubs is not None else 0
            # One owner has all homes.
            placing = Placing(n, options.owners, options.owner_fn) if options.owners > 1 else own.placing
            own = _place(edges.select("graph_id", "src", "dst"), placing, m, channels_only=options.force_channels)
        return _search(spark, own, roots, options, n)


class _Rule:
    """How offers for a vertex are made, compared and read."""

    def __init__(self, o: Options):
        rule = "min" if o.parent_rule == "local_first" else o.parent_rule
        self.agg = {"min": F.min, "max": F.max, "any": F.any_value}[rule]
        self.parts = ["remote"] * (o.parent_rule == "local_first") + ["u"] + ["root"] * o.track_root
        self.track_root = o.track_root

    def offer(self) -> Column:
        return (F.col("u") if len(self.parts) == 1 else F.struct(*self.parts)).alias("offer")

    def read(self) -> list[Column]:
        """parent and, where it is tracked, root."""
        own = (lambda c: F.col("offer")) if len(self.parts) == 1 else (lambda c: F.col(f"offer.{c}"))
        return [own("u").alias("parent")] + [own("root").alias("root")] * self.track_root

    def best(self, df: DataFrame, place: str) -> DataFrame:
        return df.groupBy(place, "graph_id", "v").agg(self.agg("offer").alias("offer"))


def _search(spark, own: Placed, roots: DataFrame | int, o: Options, n: int) -> BfsResult:
    began, rule, placing = time.time(), _Rule(o), own.placing
    owners = Placing(n, o.owners, o.owner_fn)
    keys = ["home", "graph_id", "v"]
    if isinstance(roots, int):
        roots = spark.createDataFrame([(0, roots)], "graph_id long, v long")
    kinds = dict(roots.dtypes)
    start = roots.select(*(F.col(c) if kinds[c] == "bigint" else F.col(c).cast("long").alias(c) for c in ("graph_id", "v")))
    if start.where("graph_id is null or v is null or v < 0").limit(1).count():
        raise BadGraph("a root is null or negative")
    extra = ["root"] * o.track_root
    columns = [*keys, "parent", *extra]
    frontier = start.distinct().withColumn("parent", F.lit(None).cast("long"))
    frontier = frontier.withColumn("root", F.col("v")) if o.track_root else frontier
    seen = Observation()
    frontier = _at_home(frontier.observe(seen, F.count("*").alias("n")), placing, "v").select(*columns).checkpoint()
    claims = [int(seen.get["n"])]
    levels = [frontier.withColumn("level", F.lit(0))]
    visited = [frontier.select(*keys)]
    packed, wide = None, False

    def pack(before: DataFrame | None) -> tuple[DataFrame, bool]:
        """The bits of all visited vertices, and whether they may be broadcast."""
        all_bits = bits.build(frontier.withColumn("v", placing.local("v")), ("home", "graph_id"))
        if before is not None:
            both = before.unionByName(all_bits).repartitionById(placing.homes, "home")
            all_bits = bits.merged(both, ("home", "graph_id"))
        rows = Observation()
        all_bits = all_bits.observe(rows, F.count("*").alias("n")).checkpoint()
        # A broadcast that was asked for is still refused beyond ten times the limit.
        held = int(rows.get["n"]) * bits.BYTES
        return all_bits, o.bitmap == "auto" and held <= bits.BROADCAST_BYTES or o.bitmap == "broadcast" and held <= 10 * bits.BROADCAST_BYTES

    def check(df: DataFrame, broadcast: bool) -> DataFrame:
        return bits.unvisited(df, packed, broadcast, ("home", "graph_id"), placing.local("v"))

    def expand(edges: DataFrame, place: str) -> DataFrame:
        """(place, graph_id, v, offer) of the frontier's edges. Edges of hubs are
        at their targets' homes and meet broadcast rows."""
        mine = frontier.select(F.col("home").alias("home_"), F.col("graph_id").alias("graph_"), F.col("v").alias("u"), *extra)
        on = [] if o.shared_graph else [F.col("graph_") == F.col("graph_id")]
        on.append(F.col("u") == F.col("src"))
        if place == "home":
            listed = own.hub_list.select(F.col("graph_id").alias("graph_"), F.col("src").alias("u"))
            listed = listed.drop("graph_").distinct() if o.shared_graph else listed
            mine = F.broadcast(mine.join(F.broadcast(listed), listed.columns, "left_semi"))
        else:
            on, mine = [F.col("home_") == F.col("source"), *on], mine.hint("merge")
        graph = F.col("graph_").alias("graph_id") if o.shared_graph else F.col("graph_id")
        both = mine.join(edges, reduce(Column.__and__, on)).select(place, graph, F.col("dst").alias("v"), "u", *extra)
        return both.withColumn("remote", owners.home("u") != owners.home("v")) if "remote" in rule.parts else both

    def deep() -> bool:
        """Whether one task should go on: many levels of few vertices, of one graph."""
        if o.method == "owner" or o.count_exchanges or o.shared_graph or rule.parts != ["u"] or own.cut is not None:
            return False
        if len(claims) <= DEEP_LEVELS or claims[-1] * DEEP_SHARE > n or own.m > TASK_EDGES or n > TASK_VERTICES:
            return False
        return frontier.agg(F.count_distinct("graph_id")).first()[0] == 1

    def finish_in_task() -> DataFrame:
        """The tree from the frontier's level on, with reads and offers."""
        graph = frontier.first()["graph_id"]
        edges = own.edges.select("graph_id", "src", "dst")
        edges = edges if own.hubs is None else edges.unionAll(own.hubs.select("graph_id", "src", "dst"))
        seen = reduce(DataFrame.unionByName, visited).where(F.col("graph_id") == graph)
        rest = search_in_task(edges.where(F.col("graph_id") == graph), frontier, seen, level=len(claims) - 1, max_level=o.max_level, target=o.target, largest=o.parent_rule == "max")
        return rest.select(placing.home("v").alias("home"), F.lit(graph).cast("long").alias("graph_id"), "v", "parent", "level", "reads", "offers").checkpoint()

    if o.method != "plain":
        packed, wide = pack(None)
    observed = []
    while claims[-1] and (o.max_level is None or len(claims) <= o.max_level):
        if o.target is not None and len(levels) > 1 and levels[-1].where(F.col("v") == o.target).limit(1).count():
            break
        if deep():
            rest = finish_in_task()
            levels.append(rest.where(F.col("level") >= len(claims)).drop("reads", "offers"))
            per = rest.groupBy("level").agg(F.count("*").alias("n"), F.sum("reads").alias("reads"), F.sum("offers").alias("offers")).orderBy("level").collect()
            for row, below in zip(per, [*per[1:], None]):
                found = (below["offers"], below["n"]) if below else (0, 0)
                observed.append({"level": row["level"], "reads": row["reads"], "survivors": found[0], "claims": found[1]})
            claims += [row["n"] for row in per[1:]]
            break
        counts: dict[str, list[Observation]] = {}

        def count(df: DataFrame, name: str, counts: dict = counts) -> DataFrame:
            counts.setdefault(name, []).append(Observation())
            return df.observe(counts[name][-1], F.count("*").alias("n"))

        def offers(edges: DataFrame, place: str) -> DataFrame:
            return count(expand(edges, place), "reads").select(place, "graph_id", "v", rule.offer())

        def at_home(df: DataFrame) -> DataFrame:
            return _at_home(df, placing, "v").select("home", "graph_id", "v", "offer")

        before = o.method == "owner" or o.method == "bitmap" and o.check_first
        sides = []
        if own.cut is not None:
            if not o.force_channels:
                near = offers(own.edges, "source").withColumnRenamed("source", "home")
                sides.append(rule.best(count(check(near, False), "survivors"), "home"))
            far = offers(own.cut, "source")
            if o.check_remote and wide:
                far = check(far.withColumn("home", placing.home("v")), True).select("source", "graph_id", "v", "offer")
            far = count(far, "tuples")
            far = rule.best(far, "source") if o.combine else far
            if o.batch and o.batch > 1:
                packets = count(batched(far.withColumn("home", placing.home("v")), o.batch), "packets")
                far = unbatched(packets.repartitionById(placing.homes, "home"))
            else:
                far = at_home(count(far, "packets"))
            sides.append(rule.best(count(check(count(far, "arrived"), False), "survivors"), "home"))
        else:
            found = offers(own.edges, "source")
            if before and wide:
                found = count(check(found.withColumn("home", placing.home("v")), True), "survivors").select("source", "graph_id", "v", "offer")
            if before and not wide:
                found = count(check(count(at_home(found), "arrived"), False), "survivors")
            else:
                found = at_home(rule.best(found, "source"))
            sides.append(rule.best(found, "home"))
        if own.hubs is not None:
            found = offers(own.hubs, "home")
            found = count(check(found, False), "survivors") if before else found
            sides.append(rule.best(found, "home"))
        claimed = sides[0]
        if len(sides) > 1:
            # Not a join of the sides: its estimated size, a product, would square from level to level.
            claimed = rule.best(reduce(DataFrame.unionByName, sides).repartitionById(placing.homes, "home"), "home")
        claimed = claimed.select(*keys, *rule.read())
        # Where rows are counted before a check, the optimizer can't move the check to before the exchange.
        if o.method == "plain":
            claimed = count(claimed, "offered")
            for old in visited:
                claimed = claimed.hint("merge").join(old, keys, "left_anti")
        elif not before:
            claimed = check(count(claimed, "offered"), False)
        claimed = count(claimed.select(*columns), "claims")
        exchanges = exchanges_in(claimed) if o.count_exchanges else None
        frontier = claimed.checkpoint()
        row = {"level": len(claims) - 1} | {name: sum(int(x.get["n"]) for x in own_counts) for name, own_counts in counts.items()}
        row = {"survivors": row["reads"]} | row | ({"exchanges": exchanges} if o.count_exchanges else {})
        claims.append(row["claims"])
        observed.append(row)
        if not claims[-1]:
            break
        levels.append(frontier.withColumn("level", F.lit(len(claims) - 1)))
        visited.append(frontier.select(*keys))
        if len(visited) > COMPACT_EVERY:
            visited = [reduce(DataFrame.unionByName, visited).repartitionById(placing.homes, "home").checkpoint()]
        if len(levels) > COMPACT_EVERY:
            levels = [reduce(DataFrame.unionByName, levels).checkpoint()]
        if packed is not None:
            packed, wide = pack(packed)
    claims = claims if claims[-1] else claims[:-1]
    tree = reduce(DataFrame.unionByName, levels)
    tree = tree.select("graph_id", "v", F.col("level").cast("int").alias("level"), "parent", *extra)
    name = o.method + ("" if o.method != "bitmap" or o.check_first else "_unchecked")
    return BfsResult(tree, claims, time.time() - began, name, n, observed)
