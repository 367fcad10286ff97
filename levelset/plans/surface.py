"""The relational surface around the searches: scans, sources, sinks, joins, aggregates, windows, sets, functions, streams in batch form."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from levelset.functions import ids
from levelset.operators import heavy as H
from levelset.operators import measures as M
from levelset.operators import variants as V
from levelset.operators import wire as X
from levelset.plans.oracle import PAIRS, ctes, wire
from levelset.plans.queries import add
from levelset.sources.graphs import pairs
from levelset.sources.tables import table

OP = "order_part"


def _frontier(w, level: int = 3):
    return w.tree(OP).where(F.col("level") == level).select("vertex")


# Scans, sources, sinks.
add("scan_prune_lineitem", lambda w: table(w.spark, w.sf_dir, "lineitem").where("l_orderkey < 100 and l_quantity > 10").select("l_orderkey", "l_partkey"), "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_orderkey < 100 AND l_quantity > 10")


def _source(w):
    from levelset.sources.datasource import register

    register(w.spark)
    return w.spark.read.format("rmat").option("scale", 8).load()


add("source_rmat_s8", _source, f"SELECT edge_id, a AS src, b AS dst FROM ({PAIRS['rmat_s8']})")


def _sink(w):
    """A tree written a folder per level, and read again with a level pruned by folder."""
    from levelset.sources.files import read_tree, write_tree

    path = w.scratch("tree")
    write_tree(w.tree(OP), path)
    return read_tree(w.spark, path).where("level >= 2")


add("sink_roundtrip", _sink, ctes(OP) + "SELECT vertex, level, parent FROM tree WHERE level >= 2")


def _csv(w):
    from levelset.sources.files import read_edges

    path = w.scratch("edges-csv")
    pairs(w.spark, w.sf_dir, "turns").select("a", "b").write.mode("overwrite").csv(path)
    return read_edges(w.spark, path)


add("source_csv_turns", _csv, f"SELECT a::BIGINT AS a, b::BIGINT AS b FROM ({PAIRS['turns']})")

# Projections and filters.
add("edges_no_loops", lambda w: pairs(w.spark, w.sf_dir, "rmat_s8").where("a <> b").select("a", "b"), f"SELECT a, b FROM ({PAIRS['rmat_s8']}) WHERE a <> b")
add("edges_by_kind", lambda w: w.graph("entity").edges.groupBy((F.col("src") % 8).alias("src_kind"), (F.col("dst") % 8).alias("dst_kind")).agg(F.count("*").alias("edges")), ctes("entity") + "SELECT src % 8 AS src_kind, dst % 8 AS dst_kind, count(*) AS edges FROM edges GROUP BY 1, 2")

# Joins.
_NEAR = ctes(OP) + "SELECT e.src, e.dst FROM edges e JOIN tree t ON t.vertex = e.src WHERE t.level = 3"
add("join_broadcast_heavy", lambda w: H.tagged_edges(w.graph("cust_supp"), w.heavy("cust_supp", 16)).groupBy("src_heavy").agg(F.count("*").alias("edges")), ctes("cust_supp") + "SELECT hs AS src_heavy, count(*) AS edges FROM tag GROUP BY 1")
add("join_smj_frontier", lambda w: w.graph(OP).edges.hint("merge").join(_frontier(w).select(F.col("vertex").alias("src")), "src").select("src", "dst"), _NEAR)
add("join_shj_frontier", lambda w: w.graph(OP).edges.join(_frontier(w).select(F.col("vertex").alias("src")).hint("shuffle_hash"), "src").select("src", "dst"), _NEAR)
add("join_semi_frontier", lambda w: w.graph(OP).edges.join(_frontier(w).select(F.col("vertex").alias("src")), "src", "left_semi").select("src", "dst"), _NEAR)
add("join_anti_visited", lambda w: w.graph(OP).edges.join(w.tree(OP).where("level <= 3").select(F.col("vertex").alias("dst")), "dst", "left_anti").select("src", "dst"), ctes(OP) + "SELECT src, dst FROM edges WHERE dst NOT IN (SELECT vertex FROM tree WHERE level <= 3)")
add("join_outer_unreached", lambda w: w.graph("order_chain").degrees.select(F.col("src").alias("vertex")).join(w.tree("order_chain"), "vertex", "left").select("vertex", "level", "parent"), ctes("order_chain") + "SELECT n.vertex, n.level, t.parent FROM node n LEFT JOIN tree t USING (vertex)")


def _theta(w):
    """Blocks of 64 sources against a short list of id ranges: the small side is a literal table."""
    blocks = w.graph(OP).adjacency.groupBy(F.shiftright("src", 6).alias("block")).agg(F.count("*").alias("sources"))
    ranges = w.spark.range(8).select(F.col("id").alias("k"), (F.col("id") * 200).alias("low"), (F.col("id") * 200 + 250).alias("high"))
    return blocks.join(F.broadcast(ranges), (F.col("block") >= F.col("low")) & (F.col("block") < F.col("high"))).groupBy("k").agg(F.sum("sources").alias("sources"))


add("join_theta_blocks", _theta, ctes(OP) + "SELECT k, count(*) AS sources FROM deg JOIN range(8) r(k) ON (src >> 6) >= k * 200 AND (src >> 6) < k * 200 + 250 GROUP BY k")


def _range_owner(w):
    """Vertices in their owner's id range: the range join has an equality on a coarse key, so no pairs are tried in vain."""
    g = w.graph(OP)
    bits = g.local_bits(8)
    owners = w.spark.range(8).select(F.col("id").alias("node"), F.shiftleft("id", bits).alias("low"), F.shiftleft(F.col("id") + 1, bits).alias("high"))
    v = g.adjacency.select("src", ids.owner(F.col("src"), 8, "block", bits).alias("key"))
    return v.join(F.broadcast(owners), (F.col("key") == F.col("node")) & (F.col("src") >= F.col("low")) & (F.col("src") < F.col("high"))).groupBy("node").agg(F.count("*").alias("vertices"))


add("join_range_owner", _range_owner, ctes(OP) + "SELECT k AS node, count(*) AS vertices FROM deg, bits, range(8) r(k) WHERE src >= k << b AND src < (k + 1) << b GROUP BY k".replace("k << b", "(k << b)").replace("(k + 1) << b", "((k + 1) << b)"))
_EV = "(SELECT event_id, ts, user_id, event_type FROM events)"


def _interval(w):
    """View-click pairs within an hour: equal user and hour bucket (or the next), then the exact condition."""
    e = table(w.spark, w.sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type").withColumn("hour", F.floor(F.unix_timestamp("ts") / 3600))
    v = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("ts").alias("v_ts"), F.explode(F.array(F.col("hour"), F.col("hour") + 1)).alias("hour"))
    c = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), F.col("ts").alias("c_ts"), "hour")
    return v.join(c, ["user_id", "hour"]).where("c_ts > v_ts and c_ts <= v_ts + interval 1 hour").select("user_id", "view_id", "click_id")


add("join_interval_events", _interval, f"SELECT v.user_id, v.event_id AS view_id, c.event_id AS click_id FROM {_EV} v JOIN {_EV} c ON v.user_id = c.user_id AND v.event_type = 'view' AND c.event_type = 'click' AND c.ts > v.ts AND c.ts <= v.ts + INTERVAL 1 HOUR")


def _asof(w):
    """The last event of a user up to a moment each day: union and carry forward, one shuffle, no range of pairs."""
    e = table(w.spark, w.sf_dir, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"), "event_id")
    asked = e.select("user_id", F.date_trunc("day", "ts").alias("ts")).distinct().withColumn("event_id", F.lit(None).cast("long"))
    every = e.withColumn("ask", F.lit(0)).unionByName(asked.withColumn("ask", F.lit(1)))
    order = Window.partitionBy("user_id").orderBy("ts", "ask", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return every.withColumn("last_event", F.last("event_id", ignorenulls=True).over(order)).where("ask = 1").select("user_id", F.date_format("ts", "yyyy-MM-dd").alias("day"), "last_event")


add("join_asof_user_events", _asof, "SELECT a.user_id, strftime(a.d, '%Y-%m-%d') AS day, e.event_id AS last_event FROM (SELECT DISTINCT user_id, date_trunc('day', ts)::TIMESTAMP AS d FROM events) a ASOF LEFT JOIN events e ON e.user_id = a.user_id AND e.ts <= a.d")

# Aggregates.
add("agg_min_parent", lambda w: w.graph(OP).edges.join(_frontier(w).select(F.col("vertex").alias("src")), "src").groupBy(F.col("dst").alias("vertex")).agg(F.min("src").alias("parent")), ctes(OP) + "SELECT e.dst AS vertex, min(e.src) AS parent FROM edges e JOIN tree t ON t.vertex = e.src WHERE t.level = 3 GROUP BY e.dst")
add("agg_adjacency_lists", lambda w: w.graph(OP).adjacency.select("src", "degree", F.array_join(F.transform("nbrs", lambda x: x.cast("string")), ",").alias("nbrs")), ctes(OP) + "SELECT src, count(*) AS degree, string_agg(dst::VARCHAR, ',' ORDER BY dst) AS nbrs FROM edges GROUP BY src")
add("agg_distinct_edges", lambda w: pairs(w.spark, w.sf_dir, OP).agg(F.count("*").alias("raw"), F.count_distinct("a", "b").alias("pairs"), F.count_distinct("a").alias("orders")), f"SELECT count(*) AS raw, count(DISTINCT (a, b)) AS pairs, count(DISTINCT a) AS orders FROM ({PAIRS[OP]})")
add("agg_approx_distinct", lambda w: pairs(w.spark, w.sf_dir, OP).agg(F.approx_count_distinct("a").alias("orders"), F.approx_count_distinct("b").alias("parts")))
add("agg_bitmap_words", lambda w: V.words(w.tree(OP).where("level <= 3")), ctes(OP) + "SELECT vertex >> 6 AS word_id, bit_or(CASE WHEN vertex & 63 = 63 THEN -9223372036854775808 ELSE 1::BIGINT << (vertex & 63)::INT END) AS bits FROM tree WHERE level <= 3 GROUP BY 1")


def _messages(w):
    return M.forward_messages(w.tree(OP), w.graph(OP), 4).select("level", F.when(F.col("from_node") == F.col("to_node"), "local").otherwise("remote").alias("kind"), "to_node")


_MSG = ctes(OP, 4) + ", msg AS (SELECT level, CASE WHEN f = t THEN 'local' ELSE 'remote' END AS kind, t::INT AS to_node FROM fwd) "
add("agg_rollup_messages", lambda w: _messages(w).rollup("level", "kind").agg(F.count("*").alias("messages")), _MSG + "SELECT level, kind, count(*) AS messages FROM msg GROUP BY ROLLUP (level, kind)")
add("agg_cube_messages", lambda w: _messages(w).cube("kind", "to_node").agg(F.count("*").alias("messages")), _MSG + "SELECT kind, to_node, count(*) AS messages FROM msg GROUP BY CUBE (kind, to_node)")
add("agg_sets_messages", lambda w: _messages(w).groupingSets([["level"], ["kind", "to_node"]], "level", "kind", "to_node").agg(F.count("*").alias("messages")), _MSG + "SELECT level, kind, to_node, count(*) AS messages FROM msg GROUP BY GROUPING SETS ((level), (kind, to_node))")

# Windows, sorts, sets.
add("win_rank_degree", lambda w: w.graph("cust_supp").degrees.select("src", "degree", F.rank().over(Window.partitionBy(F.col("src") % 8).orderBy(F.col("degree").desc())).alias("r"), F.dense_rank().over(Window.partitionBy(F.col("src") % 8).orderBy(F.col("degree").desc())).alias("dr"), F.ntile(4).over(Window.partitionBy(F.col("src") % 8).orderBy(F.col("degree").desc(), "src")).alias("q")), ctes("cust_supp") + "SELECT src, degree, (rank() OVER w)::INT AS r, (dense_rank() OVER w)::INT AS dr, (ntile(4) OVER (PARTITION BY src % 8 ORDER BY degree DESC, src))::INT AS q FROM deg WINDOW w AS (PARTITION BY src % 8 ORDER BY degree DESC)")
add("win_lag_growth", lambda w: w.tree(OP).groupBy("level").agg(F.count("*").alias("n")).select("level", "n", F.lag("n").over(Window.orderBy("level")).alias("before"), F.round(F.col("n") / F.lag("n").over(Window.orderBy("level")), 6).alias("growth"), F.first("n").over(Window.orderBy("level")).alias("first")), ctes(OP) + "SELECT level, n, lag(n) OVER w AS before, round(n / lag(n) OVER w, 6) AS growth, first_value(n) OVER w AS first FROM (SELECT level, count(*) AS n FROM tree GROUP BY level) WINDOW w AS (ORDER BY level)")
add("win_running_bytes", lambda w: _running(w), ctes(OP, 4) + wire() + " SELECT level, f::INT AS from_node, t::INT AS to_node, d, s, size::INT AS size, sum(size) OVER (PARTITION BY level, f, t ORDER BY d, s ROWS UNBOUNDED PRECEDING)::BIGINT AS upto FROM sized")


def _running(w):
    g = w.graph(OP)
    rows = X.sized(M.forward_messages(w.tree(OP), g, 4), g.local_bits(4))
    return rows.withColumn("upto", F.sum("size").over(Window.partitionBy(*X.CHANNEL).orderBy("d", "s").rowsBetween(Window.unboundedPreceding, 0)))


add("topk_degree", lambda w: w.graph("entity").degrees.orderBy(F.col("degree").desc(), "src").limit(20), ctes("entity") + "SELECT src, degree FROM deg ORDER BY degree DESC, src LIMIT 20")
add("topk_per_kind", lambda w: w.graph("entity").degrees.withColumn("kind", F.col("src") % 8).withColumn("r", F.row_number().over(Window.partitionBy("kind").orderBy(F.col("degree").desc(), "src"))).where("r <= 3"), ctes("entity") + "SELECT src, degree, src % 8 AS kind, (row_number() OVER (PARTITION BY src % 8 ORDER BY degree DESC, src))::INT AS r FROM deg QUALIFY r <= 3")


def _near_two(w):
    g = w.graph(OP)
    a, b = g.default_root(), g.roots(1)[0]
    near = lambda r: g.edges.where(F.col("src") == r).select(F.col("dst").alias("x")).join(g.edges, F.col("x") == F.col("src")).select("dst")
    return near(a), near(b)


_TWO = ctes(OP) + ", one AS (SELECT f.dst FROM edges e JOIN edges f ON f.src = e.dst WHERE e.src = (SELECT min(src) FROM edges)), two AS (SELECT f.dst FROM edges e JOIN edges f ON f.src = e.dst WHERE e.src = (SELECT src FROM deg ORDER BY md5('42:' || src), src LIMIT 1)) "
add("set_union_reach", lambda w: (lambda p: p[0].union(p[1]).distinct())(_near_two(w)), _TWO + "SELECT dst FROM one UNION SELECT dst FROM two")
add("set_intersect_reach", lambda w: (lambda p: p[0].intersect(p[1]))(_near_two(w)), _TWO + "SELECT dst FROM one INTERSECT SELECT dst FROM two")
add("set_except_reach", lambda w: (lambda p: p[0].subtract(p[1]))(_near_two(w)), _TWO + "SELECT dst FROM one EXCEPT SELECT dst FROM two")
add("set_union_all_reach", lambda w: (lambda p: p[0].union(p[1]))(_near_two(w)), _TWO + "SELECT dst FROM one UNION ALL SELECT dst FROM two")
add("set_except_all_reach", lambda w: (lambda p: p[0].exceptAll(p[1]))(_near_two(w)), _TWO + "SELECT dst FROM one EXCEPT ALL SELECT dst FROM two")

# Functions.
add("fn_string_pages", lambda w: table(w.spark, w.sf_dir, "pages").select("page_id", F.regexp_extract("url", "://([^/?#]*)", 1).alias("host"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("links"), F.md5(F.col("url").cast("binary")).alias("digest"), F.concat_ws("|", F.element_at(F.split("url", "://"), 1), F.upper(F.substring_index(F.regexp_extract("url", "://([^/?#]*)", 1), ".", -1))).alias("label")), "SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))::INT AS links, md5(url) AS digest, split_part(url, '://', 1) || '|' || upper(string_split(regexp_extract(url, '://([^/?#]*)', 1), '.')[-1]) AS label FROM pages")
def _daily(w):
    e = table(w.spark, w.sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.count_distinct(F.date_trunc("hour", "ts")).alias("hours"), F.count_distinct("user_id", "props").alias("edges"), F.min(F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date"))).alias("since"))


add("fn_date_graph", lambda w: _daily(w), "SELECT strftime(ts, '%Y-%m-%d') AS day, count(DISTINCT date_trunc('hour', ts)) AS hours, count(DISTINCT (user_id, props)) AS edges, min(date_diff('day', DATE '2024-01-01', ts::DATE))::INT AS since FROM events GROUP BY 1")
add("fn_bits", lambda w: w.graph(OP).degrees.select("src", F.bit_count("src").cast("int").alias("ones"), F.shiftright("src", 6).alias("word"), F.col("src").bitwiseAND(F.lit(63)).alias("bit"), F.pmod("src", F.lit(7)).alias("m"), F.round(F.log2("degree"), 6).alias("lg")), ctes(OP) + "SELECT src, bit_count(src)::INT AS ones, src >> 6 AS word, src & 63 AS bit, src % 7 AS m, round(log2(degree), 6) AS lg FROM deg")
add("fn_array_nbrs", lambda w: w.graph(OP).adjacency.select("src", F.aggregate("nbrs", F.lit(0).cast("long"), lambda s, x: s + x).alias("total"), F.size(F.filter("nbrs", lambda x: x % 16 == 2)).alias("even"), F.element_at(F.slice("nbrs", 1, 2), -1).alias("second"), F.array_position("nbrs", F.array_max("nbrs")).alias("last_at"), F.size(F.array_intersect("nbrs", F.transform(F.sequence(F.lit(0), F.lit(31)), lambda k: (k * 8 + 2).cast("long")))).alias("low")), ctes(OP) + "SELECT src, sum(dst)::BIGINT AS total, CAST(count(*) FILTER (WHERE dst % 16 = 2) AS INT) AS even, max(dst) FILTER (WHERE pos <= 2) AS second, count(*) AS last_at, CAST(count(*) FILTER (WHERE dst < 256 AND dst % 8 = 2) AS INT) AS low FROM adj GROUP BY src")
add("fn_map_stats", lambda w: w.graph("entity").degrees.groupBy((F.col("src") % 8).alias("k")).agg(F.count("*").alias("n")).groupBy().agg(F.map_from_entries(F.collect_list(F.struct(F.col("k"), F.col("n")))).alias("m")).select(F.explode("m").alias("kind", "vertices")), ctes("entity") + "SELECT src % 8 AS kind, count(*) AS vertices FROM deg GROUP BY 1")
add("fn_json_props", lambda w: table(w.spark, w.sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k long")["k"].alias("k2"), F.to_json(F.struct("event_type")).alias("j")), "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k, json_extract_string(props, '$.k')::BIGINT AS k2, '{\"event_type\":\"' || event_type || '\"}' AS j FROM events")
add("sample_roots", lambda w: w.spark.createDataFrame([(i, v) for i, v in enumerate(w.graph(OP).roots(8))], "i int, vertex bigint"), ctes(OP) + "SELECT (row_number() OVER (ORDER BY md5('42:' || src), src) - 1)::INT AS i, src AS vertex FROM deg QUALIFY i < 8")


def _recursive(w):
    """Hops by a recursive query: levels up to a bound, smallest kept; for tiny graphs, since it cannot see earlier levels."""
    w.graph("turns").edges.createOrReplaceTempView("levelset_turn_edges")
    return w.spark.sql(
        "WITH RECURSIVE hop(vertex, level) MAX RECURSION LEVEL 5 AS (SELECT min(src), 0 FROM levelset_turn_edges UNION ALL SELECT e.dst, h.level + 1 FROM hop h JOIN levelset_turn_edges e ON e.src = h.vertex WHERE h.level < 3) SELECT vertex, min(level) AS level FROM hop GROUP BY vertex"
    )


add("sql_recursive_khop", _recursive, ctes("turns", cap="AND t.level < 3") + "SELECT vertex, level FROM tree")


def _report(w):
    """SQL over the views of edges, tree and levels."""
    w.graph(OP).edges.createOrReplaceTempView("graph_edges")
    w.tree(OP).createOrReplaceTempView("bfs_tree")
    M.level_profile(w.tree(OP), w.graph(OP)).createOrReplaceTempView("level_stats")
    return w.spark.sql("SELECT s.level, s.direction, s.frontier_vertices, count(t.parent) AS tree_edges, count(DISTINCT t.parent) AS parents FROM level_stats s JOIN bfs_tree t ON t.level = s.level GROUP BY s.level, s.direction, s.frontier_vertices")


add("sql_tree_report", _report, ctes(OP) + "SELECT p.level, p.direction, p.fv AS frontier_vertices, count(t.parent) AS tree_edges, count(DISTINCT t.parent) AS parents FROM prof p JOIN tree t ON t.level = p.level GROUP BY ALL")


def _udtf(w):
    """Packets taken apart by a table function, one call per packet."""

    @F.udtf(returnType="d bigint, s bigint")
    class Unpack:
        def eval(self, payload: bytes):
            from levelset.operators.wire import decode

            yield from decode(payload)

    g = w.graph(OP)
    X.encoded(M.forward_messages(w.tree(OP), g, 4), g.local_bits(4)).createOrReplaceTempView("levelset_packets")
    w.spark.udtf.register("unpack_packet", Unpack)
    return w.spark.sql("SELECT p.level, u.d, u.s FROM levelset_packets p, LATERAL unpack_packet(p.payload) u")


add("udtf_unpack_packet", _udtf, ctes(OP, 4) + wire() + " SELECT level, d, s FROM local")
# Streams in batch form.
_W = "SELECT user_id * 8 + 5 AS vertex, ts FROM events"


def _windowed(kind):
    def query(w):
        from levelset.streaming.edges import user_edges, windowed_degree

        e = user_edges(table(w.spark, w.sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp")))
        return windowed_degree(e, kind).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "vertex", "degree")

    return query


add("stream_tumbling_degree", _windowed("tumbling"), f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, vertex, count(*) AS degree FROM ({_W}) GROUP BY ALL")
add("stream_sliding_degree", _windowed("sliding"), f"SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, vertex, count(*) AS degree FROM (SELECT vertex, unnest([time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '2000-01-01'), time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '2000-01-01') - INTERVAL 12 HOUR]) AS s FROM ({_W})) GROUP BY ALL")
add("stream_session_degree", _windowed("session"), f"SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, vertex, count(*) AS degree FROM (SELECT *, sum(fresh) OVER (PARTITION BY vertex ORDER BY ts) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY vertex ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM ({_W}))) GROUP BY vertex, g")
add("stream_interval_join", lambda w: _stream_join(w), f"SELECT v.user_id, v.event_id AS view_id, c.event_id AS click_id FROM {_EV} v JOIN {_EV} c ON v.user_id = c.user_id AND v.event_type = 'view' AND c.event_type = 'click' AND c.ts > v.ts AND c.ts <= v.ts + INTERVAL 1 HOUR")


def _stream_join(w):
    from levelset.streaming.edges import view_then_click

    e = table(w.spark, w.sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return view_then_click(e, e).select(F.col("v_user").alias("user_id"), "view_id", "click_id")


def _incremental(w):
    """Levels of the user-value graph after its events arrive in four batches."""
    from levelset.streaming.edges import IncrementalLevels, user_edges

    e = user_edges(table(w.spark, w.sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp")))
    state = IncrementalLevels(w.spark, w.graph("user_k").default_root())
    for k in range(4):
        state.apply(e.where(F.pmod("event_id", F.lit(4)) == k))
    return state.levels.select("vertex", "level")


add("stream_incremental_levels", _incremental, ctes("user_k") + "SELECT vertex, level FROM tree")


def _monitor(w):
    from levelset.streaming.edges import ComponentMonitor

    p = pairs(w.spark, w.sf_dir, "turns")
    state = ComponentMonitor(w.spark)
    for k in range(3):
        state.apply(p.where(F.pmod("a", F.lit(3)) == k))
    return state.labels.select("vertex", "component")


add("stream_component_monitor", _monitor, ctes("turns") + """, lab(vertex, component) USING KEY (vertex) AS (
  SELECT src, src FROM deg UNION
  SELECT x.vertex, x.component FROM (SELECT e.dst AS vertex, min(l.component) AS component FROM lab l JOIN edges e ON e.src = l.vertex GROUP BY e.dst) x JOIN recurring.lab r ON r.vertex = x.vertex WHERE x.component < r.component)
SELECT vertex, component FROM lab""")

add("construction_order_part", lambda w: w.spark.createDataFrame([(w.graph(OP).raw_edges, w.graph(OP).seconds)], "raw_edges bigint, construction_seconds double"))
