"""Cost and accuracy measures of searches (C1-C15, M30), as DataFrames over a tree and its graph.

``facts`` is the common ground: per vertex its level (null: unreached), degree,
and the 1-based place of its first neighbour one level up. Everything else is
sums over it, or over messages derived from it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from levelset.functions.ids import owner, strand
from levelset.operators.graph import Graph
from levelset.operators.heavy import placed_edges, tagged_edges

def by_level():
    """A window over one row per level."""
    return Window.orderBy("level")


def ordered_edges(graph: Graph) -> DataFrame:
    """src, dst, pos: each list's places, from the stored order."""
    return graph.adjacency.select("src", "offset", F.posexplode("nbrs").alias("pos0", "dst")).select("src", "dst", (F.col("offset") + F.col("pos0") + 1).cast("long").alias("pos"))


def facts(tree: DataFrame, graph: Graph) -> DataFrame:
    levels = tree.select("vertex", "level")
    up = levels.select(F.col("vertex").alias("dst"), F.col("level").alias("up"))
    near = ordered_edges(graph).join(up, "dst").groupBy("src", "up").agg(F.min("pos").alias("pos"))
    known = graph.degrees.select(F.col("src").alias("vertex"), "degree").join(levels, "vertex", "left")
    first = near.select(F.col("src").alias("vertex"), (F.col("up") + 1).alias("level"), "pos")
    return known.join(first, ["vertex", "level"], "left").select("vertex", "level", "degree", "pos")


def level_profile(tree: DataFrame, graph: Graph, switch_ratio: float = 1.0) -> DataFrame:
    """Frontier, unvisited and probes per level, the direction of the vertex rule, and edges checked."""
    per = facts(tree, graph).where("level is not null").groupBy("level").agg(F.count("*").alias("frontier_vertices"), F.sum("degree").alias("frontier_edges"), F.sum(F.coalesce("pos", F.lit(0))).alias("hits"))
    upto = by_level().rowsBetween(Window.unboundedPreceding, 0)
    per = per.withColumn("unvisited_vertices", F.lit(graph.n) - F.sum("frontier_vertices").over(upto)).withColumn("unvisited_edges", F.lit(graph.directed) - F.sum("frontier_edges").over(upto))
    ahead = lambda c: F.coalesce(F.lead(c).over(by_level()), F.lit(0))
    per = per.withColumn("probes", ahead("hits") + F.col("unvisited_edges") - ahead("frontier_edges"))
    per = per.withColumn("direction", F.when(F.col("frontier_edges") > switch_ratio * F.col("unvisited_vertices"), "up").otherwise("down"))
    checked = F.when(F.col("direction") == "up", F.col("probes")).otherwise(F.col("frontier_edges"))
    return per.withColumn("edges_checked", checked).select("level", "frontier_vertices", "frontier_edges", "unvisited_vertices", "unvisited_edges", "probes", "direction", "edges_checked")


def edges_checked(tree: DataFrame, graph: Graph) -> DataFrame:
    """strategy, edges_checked of the whole search: always down, always up, by the vertex rule, by the edge rule, best per level."""
    p = level_profile(tree, graph)
    by_edges = F.when(F.col("frontier_edges") > F.col("unvisited_edges"), F.col("probes")).otherwise(F.col("frontier_edges"))
    total = p.agg(F.sum("frontier_edges").alias("top_down"), F.sum("probes").alias("bottom_up"), F.sum("edges_checked").alias("vertex_rule"), F.sum(by_edges).alias("edge_rule"), F.sum(F.least("frontier_edges", "probes")).alias("best"))
    return total.unpivot([], ["top_down", "bottom_up", "vertex_rule", "edge_rule", "best"], "strategy", "edges_checked")


def pruning_summary(tree: DataFrame, graph: Graph) -> DataFrame:
    """plain and optimized checks, their factor, reached vertices, and checks beyond one per tree edge."""
    p = level_profile(tree, graph)
    t = p.agg(F.sum("frontier_edges").alias("plain"), F.sum("edges_checked").alias("optimized"), F.sum("frontier_vertices").alias("reached"))
    return t.select("plain", "optimized", "reached", F.round(F.try_divide(F.col("plain").cast("double"), "optimized"), 6).alias("factor"), (F.col("optimized") - F.col("reached") + 1).alias("redundant"))


def probe_counts(tree: DataFrame, graph: Graph, policy: str = "first", threads: int = 4, in_flight: int = 4) -> DataFrame:
    """level, probes of a bottom-up step at each level under a policy (M5)."""
    f = facts(tree, graph)
    if policy == "none":
        hit = F.col("degree")
    elif policy == "first":
        hit = F.col("pos")
    elif policy == "staggered":
        rounds = F.floor((F.col("pos") - 1) / threads) + 1
        hit = F.lit(0)
        for s in range(threads):  # a strand holds the places s, s + threads, ...
            hit = hit + F.least(rounds, F.ceil((F.col("degree") - s) / threads))
    elif policy == "inflight":
        hit = F.least(F.col("degree"), F.ceil(F.col("pos") / in_flight) * in_flight)
    else:
        raise ValueError(f"unknown policy {policy!r}")
    per = f.where("level is not null").groupBy("level").agg(F.sum("degree").alias("fe"), F.sum(F.coalesce(hit, F.lit(0))).cast("long").alias("hit"))
    upto = by_level().rowsBetween(Window.unboundedPreceding, 0)
    left = F.lit(graph.directed) - F.sum("fe").over(upto)
    ahead = lambda c: F.coalesce(F.lead(c).over(by_level()), F.lit(0))
    return per.select("level", (ahead("hit") + left - ahead("fe")).alias("probes"))


def direction_choice(tree: DataFrame, graph: Graph, alpha: float = 14.0) -> DataFrame:
    """level, and the direction each rule takes there."""
    p = level_profile(tree, graph)
    pick = lambda c: F.when(c, "up").otherwise("down")
    return p.select("level", F.col("direction").alias("unvisited_vertices"), pick(F.col("frontier_edges") > F.col("unvisited_edges")).alias("unvisited_edges"), pick(F.col("frontier_edges") * alpha > F.col("unvisited_edges")).alias("alpha_only"), pick(F.col("probes") < F.col("frontier_edges")).alias("best"))


def forward_messages(tree: DataFrame, graph: Graph, m: int) -> DataFrame:
    """level, from_node, to_node, src, dst of every edge that a top-down search sends."""
    bits = graph.local_bits(m)
    e = graph.edges.join(tree.select(F.col("vertex").alias("src"), "level"), "src")
    return e.select("level", owner(F.col("src"), m, "block", bits).alias("from_node"), owner(F.col("dst"), m, "block", bits).alias("to_node"), "src", "dst")


def probe_messages(tree: DataFrame, graph: Graph, m: int) -> DataFrame:
    """level, from_node, to_node, src (the asking vertex), dst (the asked one), answered, for levels that go up by the vertex rule."""
    bits = graph.local_bits(m)
    ups = level_profile(tree, graph).where("direction = 'up'").select(F.col("level").alias("at"))  # a row per level
    f = facts(tree, graph).select(F.col("vertex").alias("src"), "level", "degree", "pos")
    asked = f.join(F.broadcast(ups), F.col("level").isNull() | (F.col("level") > F.col("at")))
    last = F.when(F.col("level") == F.col("at") + 1, F.col("pos")).otherwise(F.col("degree"))
    asked = asked.select("src", "at", last.alias("last"), (F.col("level") == F.col("at") + 1).alias("claims"))
    e = ordered_edges(graph).join(asked, "src").where("pos <= last")
    return e.select(F.col("at").alias("level"), owner(F.col("src"), m, "block", bits).alias("from_node"), owner(F.col("dst"), m, "block", bits).alias("to_node"), "src", "dst", (F.coalesce("claims", F.lit(False)) & (F.col("pos") == F.col("last"))).alias("answered"))


def message_counts(tree: DataFrame, graph: Graph, m: int = 4) -> DataFrame:
    """level, kind, messages, local, remote of a search by the vertex rule (C4)."""
    downs = level_profile(tree, graph).where("direction = 'down'").select("level")
    fwd = forward_messages(tree, graph, m).join(F.broadcast(downs), "level").withColumn("kind", F.lit("forward"))
    probes = probe_messages(tree, graph, m)
    cols = ["level", "kind", "from_node", "to_node"]
    every = fwd.select(*cols).unionByName(probes.withColumn("kind", F.lit("probe")).select(*cols)).unionByName(probes.where("answered").withColumn("kind", F.lit("response")).select(*cols))
    same = (F.col("from_node") == F.col("to_node")).cast("long")
    return every.groupBy("level", "kind").agg(F.count("*").alias("messages"), F.sum(same).alias("local"), F.sum(1 - same).alias("remote"))


def heavy_message_counts(tree: DataFrame, graph: Graph, heavy: DataFrame, m: int = 4) -> DataFrame:
    """level, messages a top-down search sends without and with the heavy set (edges with a heavy end are local)."""
    e = tagged_edges(graph, heavy).join(tree.select(F.col("vertex").alias("src"), "level"), "src")
    light = (F.col("src_heavy").isNull() & F.col("dst_heavy").isNull()).cast("long")
    return e.groupBy("level").agg(F.count("*").alias("plain"), F.sum(light).alias("with_heavy"))


def combined_messages(tree: DataFrame, graph: Graph, m: int = 4) -> DataFrame:
    """level, forward messages, and those left when a node sends each destination once."""
    msgs = forward_messages(tree, graph, m).groupBy("level", "from_node", "dst").agg(F.count("*").alias("n"))
    return msgs.groupBy("level").agg(F.sum("n").alias("forward"), F.count("*").alias("combined"))


def layout_cost(tree: DataFrame, graph: Graph) -> DataFrame:
    """level, layout, entries read by a down step, words stored."""
    f = facts(tree, graph)
    per = f.where("level is not null").groupBy("level").agg(F.sum("degree").alias("fe"))
    block = F.shiftright("vertex", 6)
    sizes = f.groupBy(block.alias("block")).agg(F.count("*").alias("sources"))
    active = f.where("level is not null").select("level", block.alias("block")).distinct().join(sizes, "block").groupBy("level").agg(F.sum("sources").alias("headers"))
    totals = sizes.agg(F.count("*").alias("blocks"))
    rows = per.join(active, "level").crossJoin(F.broadcast(totals))
    n, e = F.lit(graph.n), F.lit(graph.directed)
    one = lambda name, read, words: F.struct(F.lit(name).alias("layout"), read.cast("long").alias("entries_read"), words.cast("long").alias("storage_words"))
    kinds = F.array(one("edge_list", e, 2 * e), one("skip_list", n + F.col("fe"), n + e), one("coarse_index", F.col("blocks") + F.col("headers") + F.col("fe"), n + e + F.col("blocks")))
    return rows.select("level", F.explode(kinds).alias("x")).select("level", "x.*")


def owner_balance(graph: Graph, m: int = 8, scheme: str = "block") -> DataFrame:
    """node, vertices, edges stored."""
    node = owner(F.col("src"), m, scheme, graph.local_bits(m))
    return graph.degrees.groupBy(node.alias("node")).agg(F.count("*").alias("vertices"), F.sum("degree").alias("edges"))


def heavy_balance(graph: Graph, heavy: DataFrame, m: int = 8) -> DataFrame:
    """node, edges stored when heavy lists are dealt by their other end."""
    return placed_edges(graph, heavy, m).groupBy("node").agg(F.count("*").alias("edges"))


def balance_summary(per_node: DataFrame, column: str = "edges") -> DataFrame:
    """nodes, mean, largest over mean, coefficient of variation, Gini, of a column over nodes."""
    ranked = per_node.select(F.col(column).alias("x"), F.row_number().over(Window.orderBy(column)).alias("i"))  # a row per node
    t = ranked.agg(F.count("*").alias("nodes"), F.avg("x").alias("mean"), F.max("x").alias("top"), F.stddev_pop("x").alias("sd"), F.sum(F.col("i") * F.col("x")).alias("ix"), F.sum("x").alias("s"))
    gini = 2 * F.col("ix") / (F.col("nodes") * F.col("s")) - (F.col("nodes") + 1) / F.col("nodes")
    return t.select("nodes", F.round("mean", 6).alias("mean"), F.round(F.col("top") / F.col("mean"), 6).alias("max_over_mean"), F.round(F.col("sd") / F.col("mean"), 6).alias("variation"), F.round(gini, 6).alias("gini"))


def strand_balance(graph: Graph, m: int = 4, threads: int = 4) -> DataFrame:
    """node, strand, edges: a node's lists cut so that strands serve different vertices."""
    bits = graph.local_bits(m)
    return graph.edges.groupBy(owner(F.col("src"), m, "block", bits).alias("node"), strand(F.col("dst"), threads).alias("strand")).agg(F.count("*").alias("edges"))


def buffer_demand(tree: DataFrame, graph: Graph, m: int = 4, packet_bytes: int = 512) -> DataFrame:
    """mode, entries or bytes a node must hold at once: whole in and out of its worst level, or open packets only."""
    msgs = forward_messages(tree, graph, m).where("from_node <> to_node")
    ends = msgs.select("level", F.explode(F.array("from_node", "to_node")).alias("node")).groupBy("level", "node").agg(F.count("*").alias("n"))
    bulk = ends.agg(F.coalesce(F.max("n"), F.lit(0)).alias("n")).select(F.lit("bulk").alias("mode"), (F.col("n") * 6).alias("resident_bytes"))
    open_ = tree.sparkSession.range(1).select(F.lit("pipelined").alias("mode"), F.lit(2 * (m - 1) * packet_bytes).cast("long").alias("resident_bytes"))
    return bulk.unionByName(open_)


def bulk_counts(tree: DataFrame, graph: Graph, m: int = 4) -> DataFrame:
    """level, edges scanned by the two-phase exchange and by one pass, count messages, edge messages."""
    msgs = forward_messages(tree, graph, m).groupBy("level").agg(F.count("*").alias("n"), F.sum((F.col("from_node") != F.col("to_node")).cast("long")).alias("remote"))
    return msgs.select("level", (2 * F.col("n")).alias("bulk_scans"), F.col("n").alias("pipelined_scans"), F.lit(m * (m - 1)).cast("long").alias("count_messages"), F.col("remote").alias("edge_messages"))


def bitmap_footprint(spark, scales=range(20, 41, 4), nodes=(1024, 4096, 16384, 65536)) -> DataFrame:
    """scale, nodes, bits of frontier bitmap per node under 1D and 2D decompositions (C14)."""
    grid = spark.range(1).select(F.explode(F.array(*[F.lit(s) for s in scales])).alias("scale")).select("scale", F.explode(F.array(*[F.lit(m).cast("long") for m in nodes])).alias("nodes"))
    n = F.expr("shiftleft(1L, scale)")
    root = F.sqrt("nodes").cast("long")
    return grid.select("scale", "nodes", F.floor(n / F.col("nodes")).cast("long").alias("bits_1d"), (F.floor(n / root) + F.floor(n / root)).cast("long").alias("bits_2d"))


def grid_blocks(graph: Graph, rows: int = 2, cols: int = 4) -> DataFrame:
    from levelset.operators.variants import grid_edges

    return grid_edges(graph, rows, cols).groupBy("rb", "cb").agg(F.count("*").alias("edges"))


def grid_suppression(tree: DataFrame, graph: Graph, rows: int = 2, cols: int = 4) -> DataFrame:
    """level, fold candidates before and after a block sends each destination once (M7)."""
    from levelset.operators.variants import grid_edges

    e = grid_edges(graph, rows, cols).join(tree.select(F.col("vertex").alias("src"), "level"), "src")
    per = e.groupBy("level", "rb", "dst").agg(F.count("*").alias("n"))
    return per.groupBy("level").agg(F.sum("n").alias("before"), F.count("*").alias("after"))


def validate_tree(tree: DataFrame, graph: Graph, root: int) -> DataFrame:
    """rule, violations (M30): the root, levels of tree edges, levels of graph edges, coverage, and tree edges in the graph.

    Parents one level up and a single level-0 row rule out cycles, so no chain is followed.
    """
    up = tree.select(F.col("vertex").alias("parent"), F.col("level").alias("up"))
    children = tree.where(F.col("level") > 0)
    lv = tree.select("vertex", "level")
    e = graph.edges.join(lv.select(F.col("vertex").alias("src"), F.col("level").alias("ls")), "src", "left").join(lv.select(F.col("vertex").alias("dst"), F.col("level").alias("ld")), "dst", "left")
    step = children.join(up, "parent", "left")
    parts = [
        ("root", tree.where((F.col("level") == 0) != ((F.col("vertex") == root) & (F.col("parent") == root))).agg(F.count("*").alias("v"))),
        ("level_step", step.where(~F.col("up").eqNullSafe(F.col("level") - 1)).agg(F.count("*").alias("v"))),
        ("edge_span", e.where("ls is not null and ld is not null and abs(ls - ld) > 1").agg(F.count("*").alias("v"))),
        ("coverage", e.where("(ls is null) <> (ld is null)").agg(F.count("*").alias("v"))),
        ("tree_edge", children.select(F.col("vertex").alias("src"), F.col("parent").alias("dst")).join(graph.edges, ["src", "dst"], "left_anti").agg(F.count("*").alias("v"))),
    ]
    out = None
    for name, df in parts:
        row = df.select(F.lit(name).alias("rule"), F.col("v").alias("violations"))
        out = row if out is None else out.unionByName(row)
    return out


def teps(edges, seconds):
    """Traversed edges per second as a column; null for no time or no edges."""
    return F.when((seconds > 0) & (edges > 0), edges.cast("double") / seconds)


def teps_summary(runs: DataFrame) -> DataFrame:
    """min, quartiles, median, max and harmonic mean of column teps."""
    q = lambda p: F.round(F.percentile("teps", F.lit(p)), 6)
    r = runs.where("teps is not null")
    return r.agg(F.count("*").alias("runs"), F.round(F.min("teps"), 6).alias("min_teps"), q(0.25).alias("q1"), q(0.5).alias("median"), q(0.75).alias("q3"), F.round(F.max("teps"), 6).alias("max_teps"), F.round(F.count("*") / F.sum(1 / F.col("teps")), 6).alias("harmonic_mean"))


def weak_scaling(runs: DataFrame) -> DataFrame:
    """nodes, teps, ideal (the first rate times the growth in nodes), efficiency."""
    w = Window.orderBy("nodes").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)  # a row per configuration
    ideal = F.first("teps").over(w) * F.col("nodes") / F.first("nodes").over(w)
    return runs.select("nodes", F.round("teps", 6).alias("teps"), F.round(ideal, 6).alias("ideal"), F.round(F.col("teps") / ideal, 6).alias("efficiency"))


def ablation_counts(tree: DataFrame, graph: Graph, heavy: DataFrame, m: int = 4) -> DataFrame:
    """configuration, edges checked, messages, bytes as techniques are added in turn."""
    from levelset.operators.wire import packets

    total = level_profile(tree, graph).agg(F.sum("frontier_edges").alias("plain"), F.sum("edges_checked").alias("pruned"))
    comb = combined_messages(tree, graph, m).agg(F.sum("combined").alias("combined"))
    msgs = forward_messages(tree, graph, m)
    delta = packets(msgs, graph.local_bits(m)).agg(F.sum("bytes").alias("delta_bytes"))
    light = heavy_message_counts(tree, graph, heavy, m).agg(F.sum("with_heavy").alias("light"))
    sent = message_counts(tree, graph, m).agg(F.sum("messages").alias("dir_messages"))
    row = total.crossJoin(comb).crossJoin(delta).crossJoin(light).crossJoin(sent)  # one row each
    one = lambda name, v: F.struct(F.lit(name).alias("configuration"), v.cast("long").alias("cost"))
    kinds = F.array(one("baseline_checks", F.col("plain")), one("direction_checks", F.col("pruned")), one("direction_messages", F.col("dir_messages")), one("combined_messages", F.col("combined")), one("raw_bytes", F.col("plain") * 14), one("compressed_bytes", F.col("delta_bytes")), one("heavy_messages", F.col("light")))
    return row.select(F.explode(kinds).alias("x")).select("x.*")


def receive_forward(messages: DataFrame, tree: DataFrame) -> DataFrame:
    """level, vertex, parent: forward messages (level, src, dst) that find their destination unvisited, one kept per vertex."""
    known = tree.select(F.col("vertex").alias("dst"), F.col("level").alias("at"))
    late = messages.groupBy("level", "dst").agg(F.min("src").alias("src")).join(known, "dst", "left")
    return late.where(F.col("at").isNull() | (F.col("at") > F.col("level"))).select((F.col("level") + 1).alias("level"), F.col("dst").alias("vertex"), F.col("src").alias("parent"))


def receive_probe(probes: DataFrame, tree: DataFrame) -> DataFrame:
    """level, vertex, parent: probes (level, src asks dst) whose asked vertex is in the frontier, as the forward messages they are answered with."""
    front = tree.select(F.col("vertex").alias("dst"), "level")
    return probes.join(front, ["dst", "level"], "left_semi").select("level", F.col("src").alias("vertex"), F.col("dst").alias("parent"))


def _channels(tree: DataFrame, graph: Graph, m: int) -> dict[str, tuple[DataFrame, bool]]:
    """Messages of a search by the vertex rule, each kind apart, and whether its ends are exchanged."""
    downs = level_profile(tree, graph).where("direction = 'down'").select("level")  # a row per level
    probes = probe_messages(tree, graph, m)
    return {"forward": (forward_messages(tree, graph, m).join(F.broadcast(downs), "level"), False), "probe": (probes, True), "response": (probes.where("answered"), False)}


def channel_bytes(tree: DataFrame, graph: Graph, m: int = 4) -> DataFrame:
    """level, kind, entries, packets, bytes when every kind has channels of its own."""
    from levelset.operators.wire import packets

    out = None
    for kind, (messages, swap) in _channels(tree, graph, m).items():
        per = packets(messages, graph.local_bits(m), swap=swap).groupBy("level").agg(F.sum("entries").alias("entries"), F.sum("packets").alias("packets"), F.sum("bytes").cast("long").alias("bytes"))
        rows = per.select("level", F.lit(kind).alias("kind"), "entries", "packets", "bytes")
        out = rows if out is None else out.unionByName(rows)
    return out


def ablation_in_turn(tree: DataFrame, graph: Graph, heavy: DataFrame, m: int = 4) -> DataFrame:
    """step, technique, bytes between nodes as each technique is added to those before."""
    from levelset.operators import channels as C
    from levelset.operators.wire import HEADER, RAW

    coded, ups = C.coded_channels(tree, graph, heavy, m)
    down = ~F.col("level").isin(ups) if ups else F.lit(True)
    of = lambda *variants: F.col("variant").isin(*variants)
    sent = of(C.SENT)
    steps = [
        ("plain", F.col("entries") * (HEADER + RAW), sent),
        ("coalescing", F.col("raw_bytes"), sent),
        ("compression", F.col("delta_bytes"), sent),
        ("direction", F.col("delta_bytes"), (sent & down) | of(C.ASKED, C.ANSWERED)),
        ("combining", F.col("delta_bytes"), of(C.FOLDED, C.ASKED, C.ANSWERED)),
        ("heavy set", F.col("delta_bytes"), of(C.LIGHT, C.LIGHT_ASKED, C.LIGHT_ANSWERED)),
    ]
    sums = coded.agg(*[F.coalesce(F.sum(F.when(where, cost)), F.lit(0)).cast("long").alias(f"s{k}") for k, (_, cost, where) in enumerate(steps)])
    rows = F.array(*[F.struct(F.lit(k).alias("step"), F.lit(name).alias("technique"), F.col(f"s{k}").alias("bytes")) for k, (name, *_) in enumerate(steps)])
    return sums.select(F.explode(rows).alias("x")).select("x.*")


def phase_times(found) -> DataFrame:
    """level, direction, scan, flush, receive, wait, synchronise (seconds) of a search's levels, from the metrics of its stages (C11).

    Task seconds of stages that read tables (scan), less what they wrote for others (flush); of stages that read what
    others wrote (receive), less their waiting (wait); and the level's own time in which no stage ran (synchronise).
    """
    spark = found.graph.spark
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    store, rows, begin = spark.sparkContext._jsc.sc().statusStore(), [], None
    gateway = spark.sparkContext._gateway
    listed = store.stageList(gateway.jvm.java.util.ArrayList(), False, False, gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList())
    stages = []
    for k in range(listed.size()):
        s = listed.apply(k)
        if s.submissionTime().isDefined() and s.completionTime().isDefined():
            stages.append((s.submissionTime().get().getTime() / 1e3, s.completionTime().get().getTime() / 1e3, s.executorRunTime() / 1e3, s.shuffleWriteTime() / 1e9, s.shuffleFetchWaitTime() / 1e3, s.shuffleReadBytes() > 0))
    for x in found.levels:
        begin = x["until"] - x["seconds"]
        own = [s for s in stages if begin <= s[0] <= x["until"]]
        scan = float(sum(s[2] - s[3] for s in own if not s[5]))
        receive = float(sum(s[2] - s[3] - s[4] for s in own if s[5]))
        busy, at = 0.0, begin
        for a, b, *_ in sorted(own):
            busy, at = busy + max(0.0, b - max(a, at)), max(at, b)
        rows.append((x["level"], x["direction"], scan, float(sum(s[3] for s in own)), receive, float(sum(s[4] for s in own)), max(0.0, x["seconds"] - busy), x["seconds"]))
    return spark.createDataFrame(rows, "level int, direction string, scan double, flush double, receive double, wait double, synchronise double, seconds double")
