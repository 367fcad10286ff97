"""Level-synchronous searches and their variants.

The driver loop commits one level per iteration and has two regimes.

Words (ids below ``bitmap_bits``): frontier and visited are sets of bits that the driver holds and
hands to every task as an array of 64-bit words. A step down scans the adjacency once, drops
known vertices before the only exchange, and combines candidates on both sides of it. A
step up is one stage without any exchange or join: an unvisited vertex
meets the frontier inside its own row. A light level of the coarse index is two look-ups by literal
keys, which skip row groups, and no shuffle (``looked_up`` in the log, beside the direction that the rule gave).

Joins (larger ids): frontier and visited are tables dealt like the adjacency. A step down is a
co-located join, an exchange of combined candidates and an anti join on the same dealing; a step
up probes growing slices of the lists, and only vertices without a hit go on to the next slice.

The tree is canonical: the parent is the smallest frontier neighbour, so every
strategy gives the same rows.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from levelset.checkpoints import cut
from levelset.config import SearchConfig
from levelset.functions.ids import WordSet, in_words
from levelset.operators.graph import Graph
from levelset.session import loop_settings

LEVEL_ROW = "vertex bigint, level int, parent bigint, degree bigint"
LEVEL_ARROW = pa.schema([("vertex", pa.int64()), ("level", pa.int32()), ("parent", pa.int64()), ("degree", pa.int64())])
#: Rows of light levels that the driver keeps before it writes them out.
KEPT_ROWS = 1 << 20


@dataclass
class Search:
    """A finished search: the tree (vertex, level, parent) and what happened at each level."""

    graph: Graph
    root: int
    tree: DataFrame
    levels: list[dict] = field(default_factory=list)

    @property
    def seconds(self) -> float:
        return sum(x["seconds"] for x in self.levels)


def choose_direction(stats: dict, config: SearchConfig, current: str = "down") -> str:
    """Down or up for the next step, from the frontier's edges and what is not yet visited."""
    rule, edges = config.heuristic, stats["frontier_edges"]
    if config.direction == "top_down" or rule == "always_down":
        return "down"
    if config.direction == "bottom_up" or rule == "always_up":
        return "up"
    if config.direction == "mixed":
        return "mixed"
    if rule == "unvisited_vertices":
        return "up" if edges > config.switch_ratio * stats["unvisited_vertices"] else "down"
    if rule == "unvisited_edges":
        return "up" if edges > config.switch_ratio * stats["unvisited_edges"] else "down"
    if current == "down":
        return "up" if edges > stats["unvisited_edges"] / config.alpha else "down"
    return "down" if stats["frontier_vertices"] < stats["all_vertices"] / config.beta else "up"


def _claim(candidates: DataFrame, tie: str = "min", combine: bool = True) -> DataFrame:
    """One candidate (vertex, parent) per vertex; without ``combine`` every candidate travels by itself."""
    pick = F.min("parent") if tie == "min" else F.any_value("parent")
    if not combine:
        candidates = candidates.repartition(int(candidates.sparkSession.conf.get("spark.sql.shuffle.partitions")), "vertex")
    return candidates.groupBy("vertex").agg(pick.alias("parent"))


def with_degree(claims: DataFrame, graph: Graph) -> DataFrame:
    """Claims with the degree of their vertex; the claims are the side that is hashed."""
    degree = graph.degrees.select(F.col("src").alias("vertex"), "degree")
    return degree.join(claims.hint("shuffle_hash"), "vertex").select("vertex", "parent", "degree")


def probes_of(pos: Column, degree: Column, config: SearchConfig) -> Column:
    """Probes that a vertex with its first hit at place ``pos`` (from 1) makes under the policy."""
    if config.probe_policy == "none":
        return degree
    if config.probe_policy == "staggered":
        rounds, t = F.floor((pos - 1) / config.strands) + 1, config.strands
        return sum((F.least(rounds, F.ceil((degree - s) / t)) for s in range(t)), F.lit(0)).cast("long")
    if config.probe_policy == "round_trip":
        return F.least(degree, F.ceil(pos / config.in_flight) * config.in_flight).cast("long")
    return pos


def rows_read(df: DataFrame) -> int:
    """Rows that the scans of stored tables gave when ``df`` was last run, from the metrics of its executed plan."""
    leaves, total = df._jdf.queryExecution().executedPlan().collectLeaves(), 0
    for k in range(leaves.size()):
        leaf = leaves.apply(k)
        if leaf.nodeName().startswith("Scan parquet"):
            total += leaf.metrics().apply("numOutputRows").value()
    return total


class _Rows:
    """The tree so far: checkpoints of large levels, and rows of light ones that the driver keeps (a bounded number)."""

    def __init__(self, spark: SparkSession):
        self.spark, self.large, self.small, self.kept = spark, [], [], 0

    def add(self, rows: pa.Table) -> None:
        self.small.append(rows)
        self.kept += rows.num_rows
        if self.kept > KEPT_ROWS:
            self.large.append(cut(self._local()))
            self.small, self.kept = [], 0

    def _local(self) -> DataFrame:
        return self.spark.createDataFrame(pa.concat_tables(self.small))

    def tree(self) -> DataFrame:
        parts = [*self.large, *([self._local()] if self.small else [])]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out.select("vertex", "level", "parent")


def as_rows(vertex: np.ndarray, level: int, parent: np.ndarray, degree: np.ndarray) -> pa.Table:
    return pa.Table.from_arrays([pa.array(vertex, pa.int64()), pa.array(np.full(len(vertex), level, np.int32)), pa.array(parent, pa.int64()), pa.array(degree, pa.int64())], schema=LEVEL_ARROW)


def literal_keys(column: str, keys: np.ndarray) -> Column:
    """``column`` is one of the keys: literals, which reach the Parquet scan."""
    return F.expr(f"{column} IN ({', '.join(map(str, keys.tolist()))})") if len(keys) else F.lit(False)


def _smallest(vertex: np.ndarray, parent: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each vertex once, with its smallest parent."""
    order = np.lexsort((parent, vertex))
    vertex, parent = vertex[order], parent[order]
    first = np.concatenate((np.ones(min(1, len(vertex)), bool), vertex[1:] != vertex[:-1]))
    return vertex[first], parent[first]


class WordSteps:
    """The steps of the regime of words; ``seen`` and ``front`` are the driver's sets."""

    def __init__(self, graph: Graph, config: SearchConfig):
        self.graph, self.config, self.spark = graph, config, graph.spark
        self.seen, self.front = WordSet(graph.max_id), WordSet(graph.max_id)
        self.log: dict = {}
        self.read = 0

    def take(self, df: DataFrame) -> pa.Table:
        out = df.toArrow()
        self._measure(df)
        return out

    def _measure(self, df: DataFrame) -> None:
        if self.config.measure:
            self.read += rows_read(df)

    def looked_up(self, ids: np.ndarray, level: int) -> pa.Table:
        """A light level down: the frontier's lists by literal keys, claims on the driver, their degrees by literal keys."""
        lists = self.take(self.graph.adjacency.where(literal_keys("src", ids)).select("src", "nbrs"))
        nbrs = lists["nbrs"].combine_chunks()
        vertex = nbrs.flatten().to_numpy()
        parent = np.repeat(lists["src"].to_numpy(), np.asarray(nbrs.value_lengths()))
        new = ~self.seen.holds(vertex)
        vertex, parent = _smallest(vertex[new], parent[new])
        if not len(vertex):
            return LEVEL_ARROW.empty_table()
        got = self.take(self.graph.degrees.where(literal_keys("src", vertex)).select("src", "degree"))
        of, degree = got["src"].to_numpy(), got["degree"].to_numpy()
        order = np.argsort(of)
        return as_rows(vertex, level, parent, degree[order])  # vertices ascend on both sides

    def candidates(self) -> DataFrame:
        """(vertex, parent) from the frontier to vertices that were not seen, in one pass over the layout."""
        front, seen = self.front.column(self.spark), self.seen.column(self.spark)
        if self.config.layout == "edge_list":
            rows = self.graph.edge_list().where(in_words(front, F.col("src"))).select(F.col("dst").alias("vertex"), F.col("src").alias("parent"))
        else:
            rows = self.graph.adjacency.where(in_words(front, F.col("src"))).select(F.explode("nbrs").alias("vertex"), F.col("src").alias("parent"))
        return rows.where(~in_words(seen, F.col("vertex")))

    def down(self) -> DataFrame:
        """vertex, parent, degree reached from the frontier."""
        found = self.candidates()
        if self.config.exchange == "bulk":
            found = bulk_exchange(self.graph, found, self.log)
        return with_degree(_claim(found, self.config.tie, self.config.combine), self.graph)

    def up(self, wanted: Column | None = None) -> DataFrame:
        """vertex, parent, degree, pos of unvisited vertices with a neighbour in the frontier: one stage, nothing moves.

        ``pos`` is the place of the hit in the ascending list, from which every probe policy's count follows.
        """
        front, seen = self.front.column(self.spark), self.seen.column(self.spark)
        rest = self.graph.adjacency.where(~in_words(seen, F.col("src")))
        if wanted is not None:
            rest = rest.where(wanted)
        each = rest.select("src", "offset", "degree", F.posexplode("nbrs").alias("at", "nbr")).where(in_words(front, F.col("nbr")))
        hit = each.groupBy("src").agg(F.min("nbr").alias("parent"), F.first("degree").alias("degree"), F.min(F.col("offset") + F.col("at") + 1).alias("pos"))
        return hit.select(F.col("src").alias("vertex"), "parent", "degree", "pos")

    def aside(self, level: int) -> pa.Table | None:
        """Rows of a level that come to the driver beside the step's own; a variant may have some."""
        return None

    def mixed(self) -> DataFrame:
        pivot = F.col("degree") > self.config.pivot_degree
        return self.down().where(~pivot).unionByName(self.up(pivot).drop("pos"))


def search(graph: Graph, root: int | None = None, config: SearchConfig | None = None, step=None, **options) -> Search:
    """A breadth-first tree of ``graph`` from ``root`` (default: the smallest vertex with an edge).

    ``step(frontier, visited, level, direction)`` replaces the generic step for the variants that
    bring their own, in the regime of joins. A root that is no vertex is an error.
    """
    config = config or SearchConfig(**options)
    with loop_settings(graph.spark):
        root = graph.default_root() if root is None else root
        if step is not None or graph.max_id >= config.bitmap_bits:
            return _search_by_joins(graph, root, config, step)
        return search_by_words(graph, root, config)


def root_row(graph: Graph, root: int) -> pa.Table:
    """The level of the root; a root that is no vertex is an error."""
    got = graph.degrees.where(F.col("src") == root).select("degree").take(1)
    if not got:
        raise ValueError(f"root {root} is no vertex with an edge")
    return as_rows(np.array([root]), 0, np.array([root]), np.array([got[0]["degree"]]))


class Progress:
    """Running totals of a search and the log of its levels."""

    def __init__(self, graph: Graph, config: SearchConfig):
        self.config, self.out, self.direction, self.began = config, [], "down", time.time()
        self.stats = {"all_vertices": graph.n, "unvisited_vertices": graph.n, "unvisited_edges": graph.directed, "frontier_vertices": 0, "frontier_edges": 0}

    def enter(self, n: int, e: int) -> str:
        """Book a frontier of ``n`` vertices with ``e`` edges; gives the direction of the step from it."""
        s = self.stats
        s["frontier_vertices"], s["frontier_edges"] = n, e
        s["unvisited_vertices"] -= n
        s["unvisited_edges"] -= e
        self.direction = choose_direction(s, self.config, self.direction)
        kept = ("frontier_vertices", "frontier_edges", "unvisited_vertices", "unvisited_edges")
        self.out.append({"level": len(self.out), "direction": self.direction} | {k: s[k] for k in kept})
        return self.direction

    def leave(self, **known) -> None:
        self.out[-1] |= known | {"seconds": time.time() - self.began, "until": time.time()}
        self.began = time.time()

    @property
    def stopped(self) -> bool:
        return self.config.max_level is not None and self.out[-1]["level"] >= self.config.max_level


def search_by_words(graph: Graph, root: int, config: SearchConfig, steps: WordSteps | None = None) -> Search:
    steps, rows, progress = steps or WordSteps(graph, config), _Rows(graph.spark), Progress(graph, config)
    fresh = root_row(graph, root)
    rows.add(fresh)
    ids, n, e = fresh["vertex"].to_numpy(), 1, fresh["degree"][0].as_py()
    while n:
        direction = progress.enter(n, e)
        steps.seen.add(ids)
        steps.log, steps.read, level = {}, 0, progress.out[-1]["level"] + 1
        if progress.stopped:
            progress.leave()
            break
        if not progress.stats["unvisited_vertices"]:
            progress.leave()  # every vertex with an edge has its place
            break
        probes = 0
        # Under a rule a light level is looked up whichever way the rule points: that is the least to read.
        chosen = direction == "down" or config.direction == "auto"
        light = chosen and config.layout == "coarse_index" and config.exchange == "pipelined" and e <= config.index_literals
        if light:
            steps.log["looked_up"] = True
            fresh = steps.looked_up(ids.ids() if isinstance(ids, WordSet) else ids, level)
        else:
            steps.front = WordSet(graph.max_id, ids)
            found = {"down": steps.down, "up": steps.up, "mixed": steps.mixed}[direction]()
            asked = probes_of(F.col("pos"), F.col("degree"), config) if direction == "up" else F.lit(0).cast("long")
            seen = Observation()
            out = found.withColumn("level", F.lit(level)).observe(seen, F.count("*").alias("n"), F.coalesce(F.sum("degree"), F.lit(0)).alias("e"), F.coalesce(F.sum(asked), F.lit(0)).alias("probes"))
            out = out.select("vertex", "level", "parent", "degree")
            if min(e, progress.stats["unvisited_vertices"]) <= config.driver_rows:
                fresh = steps.take(out).cast(LEVEL_ARROW)
            else:
                fresh = cut(out)
                steps._measure(out)
            probes = seen.get["probes"]
        if isinstance(fresh, pa.Table):
            ids, n = fresh["vertex"].to_numpy(), fresh.num_rows
            e = int(fresh["degree"].to_numpy().sum()) if n else 0
            if n:
                rows.add(fresh)
        else:
            n, e = seen.get["n"], seen.get["e"]
            rows.large.append(fresh)
            ids = set_of(fresh, graph.max_id) if n else np.zeros(0, np.int64)
        aside = None if light else steps.aside(level)
        if aside is not None and aside.num_rows:
            rows.add(aside)
            ids, n, e = WordSet(graph.max_id, ids, aside["vertex"].to_numpy()), n + aside.num_rows, e + int(aside["degree"].to_numpy().sum())
        if direction == "up" and not light:
            steps.log["probes"] = probes + progress.stats["unvisited_edges"] - e
        progress.leave(**steps.log, **({"rows_read": steps.read} if config.measure else {}))
    return Search(graph, root, rows.tree(), progress.out)


def set_of(level: DataFrame, max_id: int) -> WordSet:
    """The vertices of a large level, brought to the driver as words: at most max_id / 64 rows."""
    got = level.groupBy(F.shiftright("vertex", 6).alias("w")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("vertex").bitwiseAND(F.lit(63)).cast("int"))).alias("bits")).toArrow()
    out = WordSet(max_id)
    out.bits[got["w"].to_numpy()] = got["bits"].to_numpy().view(np.uint64)
    return out


def _observed(df: DataFrame) -> tuple[DataFrame, dict]:
    """A checkpoint of ``df`` (vertex, level, parent, degree) and its counters, in one job."""
    seen = Observation()
    out = cut(df.observe(seen, F.count("*").alias("n"), F.coalesce(F.sum("degree"), F.lit(0)).alias("e")))
    return out, seen.get


#: Frontier vertices a partition may hash (some 30 bytes each); a larger frontier is merged with the sorted adjacency.
HASHED_VERTICES = 1 << 23


def down_step(graph: Graph, frontier: DataFrame, size: int, config: SearchConfig) -> DataFrame:
    """Candidates (vertex, parent) reached from a frontier of ``size`` vertices, by a join where the adjacency lies."""
    front = frontier.select(F.col("vertex").alias("src"))
    how = "shuffle_hash" if size <= HASHED_VERTICES * graph.partitions else "merge"
    if config.layout == "edge_list":
        return graph.edge_list().join(front.hint(how), "src").select(F.col("dst").alias("vertex"), F.col("src").alias("parent"))
    keys = ["src"]
    if graph.cut_lists:  # the table is dealt by src and strand
        strands = graph.adjacency.where("offset > 0 or strand > 0").select("src", F.col("strand").alias("more"))  # cut lists only, at most 1 / limit of the edges
        strands = strands.groupBy("src").agg(F.array_union(F.collect_set("more"), F.array(F.lit(0))).alias("strands"))
        front = front.join(F.broadcast(strands), "src", "left").select("src", F.explode(F.coalesce("strands", F.array(F.lit(0)))).alias("strand"))
        keys = ["src", "strand"]
    near = graph.adjacency.join(front.hint(how), keys)
    return near.select(F.explode("nbrs").alias("vertex"), F.col("src").alias("parent"))


def up_by_joins(graph: Graph, frontier: DataFrame, visited: DataFrame, config: SearchConfig, wanted: Column | None = None) -> DataFrame:
    """Candidates that unvisited vertices find among their neighbours, by joins.

    Whole lists under the policy ``none``. Otherwise growing slices (4, 16, 64, ... places) meet the frontier, one
    job each, and a vertex goes on to the next slice only without a hit. Only (vertex, neighbour) pairs of a
    slice move; the lists stay where they are stored and nothing but hits is written.
    """
    members = frontier.select(F.col("vertex").alias("nbr"))
    rest = graph.adjacency.join(visited.select(F.col("vertex").alias("src")), "src", "left_anti")
    if wanted is not None:
        rest = rest.where(wanted)
    if config.probe_policy == "none":
        return rest.select("src", F.explode("nbrs").alias("nbr")).join(members, "nbr").select(F.col("src").alias("vertex"), F.col("nbr").alias("parent"))
    longest = rest.agg(F.max(F.size("nbrs"))).first()[0] or 0
    found, start, width = None, 1, 4
    while found is None or start <= longest:
        left = rest.where(F.size("nbrs") >= start)
        if found is not None:
            left = left.join(found.select(F.col("vertex").alias("src")), "src", "left_anti")
        part = left.select("src", F.explode(F.slice("nbrs", start, width)).alias("nbr")).join(members, "nbr").groupBy("src").agg(F.min("nbr").alias("parent"))
        hits = cut(part.select(F.col("src").alias("vertex"), "parent"))
        found = hits if found is None else found.unionByName(hits)
        start, width = start + width, width * 4
    return found


def _search_by_joins(graph: Graph, root: int, config: SearchConfig, step=None) -> Search:
    spark, progress = graph.spark, Progress(graph, config)
    degree = graph.degrees.select(F.col("src").alias("vertex"), "degree")
    first = root_row(graph, root)
    frontier = spark.createDataFrame(first).repartition(graph.partitions, "vertex")
    deltas, visited = [frontier], frontier
    n, e, level = 1, first["degree"][0].as_py(), 0
    while n:
        direction, log = progress.enter(n, e), {}
        if progress.stopped:
            progress.leave()
            break
        if step is not None:
            found = step(frontier, visited, level, direction)
        elif direction == "up":
            found = up_by_joins(graph, frontier, visited, config)
        elif direction == "mixed":
            low = down_step(graph, frontier, n, config).join(degree.where(F.col("degree") <= config.pivot_degree).select("vertex"), "vertex", "left_semi")
            found = low.unionByName(up_by_joins(graph, frontier, visited, config, F.col("degree") > config.pivot_degree))
        else:
            found = down_step(graph, frontier, n, config)
            if config.exchange == "bulk":
                found = bulk_exchange(graph, found, log)
        fresh = _claim(found, config.tie, config.combine).join(visited.select("vertex"), "vertex", "left_anti")
        fresh = with_degree(fresh, graph).select("vertex", F.lit(level + 1).alias("level"), "parent", "degree")
        frontier, got = _observed(fresh)
        n, e, level = got["n"], got["e"], level + 1
        deltas.append(frontier)
        visited = visited.unionByName(frontier)
        progress.leave(**log)
    tree = deltas[0]
    for d in deltas[1:]:
        tree = tree.unionByName(d)
    return Search(graph, root, tree.select("vertex", "level", "parent"), progress.out)


def bulk_exchange(graph: Graph, messages: DataFrame, log: dict) -> DataFrame:
    """The two-phase baseline: a counting scan whose sizes meet on the driver (one per owner), then a second scan that sends every message."""
    bits = graph.local_bits(graph.partitions)
    counts = messages.groupBy(F.shiftright("vertex", bits).alias("to")).count().collect()
    log["messages"] = sum(r["count"] for r in counts)
    return messages.repartition(graph.partitions, "vertex")


def with_unreached(result: Search) -> DataFrame:
    """The tree with the unreached vertices, whose level and parent are null."""
    every = result.graph.degrees.select(F.col("src").alias("vertex"))
    return every.join(result.tree, "vertex", "left")


def search_many(graph: Graph, roots: list[int], mode: str = "batched", **options) -> DataFrame:
    """root, vertex, level, parent for several roots: one after the other, or up to 64 in one loop on (root, vertex)."""
    if mode == "sequential":
        out = None
        for r in roots:
            t = search(graph, r, **options).tree.select(F.lit(r).cast("long").alias("root"), "vertex", "level", "parent")
            out = t if out is None else out.unionByName(t)
        return out
    if len(roots) > 64:
        raise ValueError("a batch holds 64 roots at most")
    spark = graph.spark
    with loop_settings(spark):
        listed = F.explode(F.array(*[F.lit(r).cast("long") for r in roots]))
        front = cut(spark.range(1).select(listed.alias("root")).select("root", F.col("root").alias("vertex"), F.lit(0).alias("level"), F.col("root").alias("parent")))
        seen, level = front, 0
        while not front.isEmpty():
            reached = graph.adjacency.join(front.select("root", F.col("vertex").alias("src")), "src").select("root", F.explode("nbrs").alias("vertex"), F.col("src").alias("parent"))
            fresh = reached.groupBy("root", "vertex").agg(F.min("parent").alias("parent")).join(seen.select("root", "vertex"), ["root", "vertex"], "left_anti")
            level += 1
            front = cut(fresh.select("root", "vertex", F.lit(level).alias("level"), "parent"))
            seen = seen.unionByName(front)
    return seen


def sequential_tree(edges: list[tuple[int, int]], root: int) -> dict[int, tuple[int, int]]:
    """The reference on the driver, for small graphs: vertex to (level, parent), smallest parent first."""
    near: dict[int, list[int]] = {}
    for a, b in edges:
        if a != b:
            near.setdefault(a, []).append(b), near.setdefault(b, []).append(a)
    reached, frontier, level = {root: (0, root)}, [root], 0
    while frontier:
        level += 1
        best: dict[int, int] = {}
        for u in frontier:
            for v in near.get(u, ()):
                if v not in reached:
                    best[v] = min(u, best.get(v, u))
        reached |= {v: (level, u) for v, u in best.items()}
        frontier = list(best)
    return reached


#: Edges that the driver-side reference accepts.
SEQUENTIAL_LIMIT = 5_000_000


def sequential_search(graph: Graph, root: int | None = None) -> DataFrame:
    """The sequential baseline as a DataFrame; guarded, since it holds all edges on the driver."""
    if graph.directed > SEQUENTIAL_LIMIT:
        raise ValueError(f"{graph.directed} edges are too many for the sequential reference")
    root = graph.default_root() if root is None else root
    pairs = [(r[0], r[1]) for r in graph.edges.where("src < dst").collect()]
    rows = [(v, lv, p) for v, (lv, p) in sequential_tree(pairs, root).items()]
    return graph.spark.createDataFrame(rows, "vertex bigint, level int, parent bigint")
