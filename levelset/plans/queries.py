"""One query per method, variant, baseline, measure and operator, with the SQL it is held against."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from levelset.functions import ids
from levelset.operators import graph as G
from levelset.operators import heavy as H
from levelset.operators import measures as M
from levelset.operators import paths as P
from levelset.operators import search as S
from levelset.operators import variants as V
from levelset.operators import wire as X
from levelset.operators.components import connected_components
from levelset.plans.oracle import PAIRS, TREE, ctes, wire
from levelset.plans.workspace import Workspace
from levelset.sources.graphs import page_targets, pairs
from levelset.sources.rmat import rmat_edges

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
BOTH = ("order_part", "entity")


def add(key: str, query: Callable[[Workspace], DataFrame], sql: str | None = None) -> None:
    """Register a query of a workspace and, where there is one, its SQL."""
    QUERIES[key] = lambda spark, sf_dir: query(Workspace(spark, sf_dir))
    if sql is not None:
        ORACLES[key] = sql


def per(fixtures, stem: str, query, sql) -> None:
    """The same query on several fixtures: ``query(workspace, fixture)``, ``sql(fixture)``."""
    for f in fixtures:
        add(f"{stem}_{f}", lambda w, f=f: query(w, f), sql(f))


# Searches: every strategy gives the canonical tree.
def _searches(stem: str, fixtures, **options) -> None:
    per(fixtures, stem, lambda w, f: S.search(w.graph(f), **options).tree, lambda f: ctes(f) + TREE)


add("bfs_sequential_order_part", lambda w: S.sequential_search(w.graph("order_part")), ctes("order_part") + TREE)
_searches("bfs_topdown", ("order_part", "cust_part", "entity", "rmat"), direction="top_down")
_searches("bfs_bottomup", BOTH, direction="bottom_up")
_searches("bfs_bottomup_noprobe", ("cust_part",), direction="bottom_up", probe_policy="none")
_searches("bfs_dirop", ("order_part", "entity", "rmat"), direction="auto")
_searches("bfs_dirop_edges", ("order_part",), direction="auto", heuristic="unvisited_edges")
_searches("bfs_dirop_alphabeta", ("order_part",), direction="auto", heuristic="alpha_beta")
_searches("bfs_mixed", ("rmat",), direction="mixed")
_searches("bfs_bulk", ("order_part",), exchange="bulk", direction="top_down")
for _k, _layout in enumerate(("edge_list", "skip_list", "coarse_index"), 1):
    _searches(f"bfs_layout_{_k}", ("order_part",), direction="top_down", layout=_layout)
per(("cust_part", "rmat"), "bfs_grid2d", lambda w, f: V.grid_search(w.graph(f)).tree, lambda f: ctes(f) + TREE)
per(("cust_supp", "part_supp", "entity", "rmat"), "bfs_heavy", lambda w, f: H.heavy_search(w.graph(f), lb=16).tree, lambda f: ctes(f) + TREE)
add("bfs_bitmap_user_k", lambda w: V.bitmap_search(w.graph("user_k")), ctes("user_k") + TREE)
add("bfs_bitmatrix_user_k", lambda w: V.bit_matrix_search(w.graph("user_k")), ctes("user_k") + TREE)

_ROOTS = "(SELECT src AS root FROM deg ORDER BY md5('42:' || src), src LIMIT 4)"


def _many(fixture: str, tail: str) -> str:
    """Levels from four roots: a recursion keyed by (root, vertex)."""
    return (
        ctes(fixture)
        + f""", many(root, vertex, level, parent) USING KEY (root, vertex) AS (
  SELECT root, root, 0, root FROM {_ROOTS}
  UNION
  SELECT t.root, e.dst, t.level + 1, min(e.src) FROM many t JOIN edges e ON e.src = t.vertex
  WHERE NOT EXISTS (SELECT 1 FROM recurring.many x WHERE x.root = t.root AND x.vertex = e.dst) GROUP BY t.root, e.dst, t.level)
"""
        + tail
    )


add("bfs_multi4_order_part", lambda w: S.search_many(w.graph("order_part"), w.graph("order_part").roots(4)), _many("order_part", "SELECT root, vertex, level, parent FROM many"))
add("bfs_multi4_sequential_cust_supp", lambda w: S.search_many(w.graph("cust_supp"), w.graph("cust_supp").roots(4), mode="sequential", direction="auto"), _many("cust_supp", "SELECT root, vertex, level, parent FROM many"))

# Probes, directions, messages.
_AHEAD = "SELECT level, (coalesce(lead(h) OVER w, 0) + left_ - coalesce(lead(fe) OVER w, 0))::BIGINT AS probes FROM (SELECT level, sum(degree) AS fe, any_value(e) - sum(sum(degree)) OVER (ORDER BY level) AS left_, sum({hit})::BIGINT AS h FROM facts, tot WHERE level IS NOT NULL GROUP BY level) WINDOW w AS (ORDER BY level)"
_STAG = "coalesce(" + " + ".join(f"least((pos - 1) // 4 + 1, ceil((degree - {s}) / 4.0))" for s in range(4)) + ", 0)"
for _name, _policy, _hit in (("none", "none", "degree"), ("first", "first", "coalesce(pos, 0)"), ("staggered4", "staggered", _STAG), ("inflight4", "inflight", "coalesce(least(degree, ceil(pos / 4.0) * 4), 0)")):
    add(f"probe_counts_{_name}_order_part", lambda w, p=_policy: M.probe_counts(w.tree("order_part"), w.graph("order_part"), p), ctes("order_part") + _AHEAD.format(hit=_hit))
per(BOTH, "direction_choice", lambda w, f: M.direction_choice(w.tree(f), w.graph(f)), lambda f: ctes(f) + "SELECT level, direction AS unvisited_vertices, CASE WHEN fe > ue THEN 'up' ELSE 'down' END AS unvisited_edges, CASE WHEN fe * 14.0 > ue THEN 'up' ELSE 'down' END AS alpha_only, CASE WHEN probes < fe THEN 'up' ELSE 'down' END AS best FROM prof")
per(BOTH, "receive_probe", lambda w, f: M.probe_messages(w.tree(f), w.graph(f), 4).groupBy("level").agg(F.count("*").alias("probes"), F.sum(F.col("answered").cast("long")).alias("responses")), lambda f: ctes(f, 4) + "SELECT level, count(*) AS probes, sum(answered::INT)::BIGINT AS responses FROM ask GROUP BY level")
per(BOTH + ("rmat",), "message_counts", lambda w, f: M.message_counts(w.tree(f), w.graph(f), 4), lambda f: ctes(f, 4) + """, every AS (
  SELECT fwd.level, 'forward' AS kind, f, t FROM fwd JOIN prof USING (level) WHERE direction = 'down'
  UNION ALL SELECT level, 'probe', f, t FROM ask UNION ALL SELECT level, 'response', f, t FROM ask WHERE answered)
SELECT level, kind, count(*) AS messages, sum((f = t)::INT)::BIGINT AS local, sum((f <> t)::INT)::BIGINT AS remote FROM every GROUP BY level, kind""")
per(BOTH, "combined_messages", lambda w, f: M.combined_messages(w.tree(f), w.graph(f), 4), lambda f: ctes(f, 4) + "SELECT level, count(*) AS forward, count(DISTINCT (f, dst)) AS combined FROM fwd GROUP BY level")
per(("cust_supp", "entity"), "heavy_messages", lambda w, f: M.heavy_message_counts(w.tree(f), w.graph(f), w.heavy(f, 16)), lambda f: ctes(f) + "SELECT level, count(*) AS plain, sum((hs IS NULL AND hd IS NULL)::INT)::BIGINT AS with_heavy FROM tag JOIN tree ON vertex = src GROUP BY level")
per(BOTH, "bulk_counts", lambda w, f: M.bulk_counts(w.tree(f), w.graph(f), 4), lambda f: ctes(f, 4) + "SELECT level, 2 * count(*) AS bulk_scans, count(*) AS pipelined_scans, 12::BIGINT AS count_messages, sum((f <> t)::INT)::BIGINT AS edge_messages FROM fwd GROUP BY level")

# Profiles and summaries.
per(BOTH + ("cust_part", "order_chain", "rmat"), "level_profile", lambda w, f: M.level_profile(w.tree(f), w.graph(f)), lambda f: ctes(f) + "SELECT level, fv AS frontier_vertices, fe::BIGINT AS frontier_edges, uv::BIGINT AS unvisited_vertices, ue::BIGINT AS unvisited_edges, probes::BIGINT AS probes, direction, (CASE WHEN direction = 'up' THEN probes ELSE fe END)::BIGINT AS edges_checked FROM prof")
per(BOTH + ("rmat",), "edges_checked", lambda w, f: M.edges_checked(w.tree(f), w.graph(f)), lambda f: ctes(f) + """SELECT strategy, c::BIGINT AS edges_checked FROM (
  SELECT 'top_down' AS strategy, sum(fe) AS c FROM prof UNION ALL SELECT 'bottom_up', sum(probes) FROM prof UNION ALL SELECT 'vertex_rule', sum(CASE WHEN fe > uv THEN probes ELSE fe END) FROM prof
  UNION ALL SELECT 'edge_rule', sum(CASE WHEN fe > ue THEN probes ELSE fe END) FROM prof UNION ALL SELECT 'best', sum(least(fe, probes)) FROM prof)""")
per(BOTH + ("order_chain", "rmat"), "pruning_summary", lambda w, f: M.pruning_summary(w.tree(f), w.graph(f)), lambda f: ctes(f) + "SELECT p::BIGINT AS plain, o::BIGINT AS optimized, r::BIGINT AS reached, round(p / o, 6) AS factor, (o - r + 1)::BIGINT AS redundant FROM (SELECT sum(fe) AS p, sum(CASE WHEN direction = 'up' THEN probes ELSE fe END) AS o, sum(fv) AS r FROM prof)")

# Packets, differences, bytes.
_LEVEL = " SELECT level, sum(entries)::BIGINT AS edges, count(*) AS packets, sum(bytes)::BIGINT AS bytes, round(sum(bytes) / sum(entries), 6) AS bytes_per_edge FROM pk GROUP BY level"


def _bytes(w, f, packet=512, codec="delta"):
    g = w.graph(f)
    return X.bytes_per_edge(M.forward_messages(w.tree(f), g, 4), g.local_bits(4), packet, codec)


for _size in (16, 64, 512, 4096):
    add(f"packets_{_size if _size > 16 else 32}_order_part", lambda w, n=max(_size, 32): _bytes(w, "order_part", n), ctes("order_part", 4) + wire(packet=max(_size, 32)) + _LEVEL)
add("packets_uncoalesced_order_part", lambda w: _bytes(w, "order_part", 0), ctes("order_part", 4) + wire() + " SELECT level, count(*) AS edges, count(*) AS packets, count(*) * 14 AS bytes, 14.0::DOUBLE AS bytes_per_edge FROM local GROUP BY level")
per(BOTH, "bytes_per_edge", lambda w, f: _bytes(w, f), lambda f: ctes(f, 4) + wire() + _LEVEL)
per(BOTH, "bytes_per_edge_raw", lambda w, f: _bytes(w, f, codec="raw"), lambda f: ctes(f, 4) + wire(raw=True) + _LEVEL)
per(BOTH, "delta_auto", lambda w, f: _bytes(w, f, codec="auto"), lambda f: ctes(f, 4) + wire() + _LEVEL.replace("sum(bytes)", "sum(least(bytes, entries * 6 + 8))"))
_DELTA = " SELECT level, sum((size = 4)::INT)::BIGINT AS short_entries, sum((size = 8)::INT)::BIGINT AS long_entries FROM sized GROUP BY level"
per(BOTH, "delta_sizes", lambda w, f: X.delta_sizes(M.forward_messages(w.tree(f), w.graph(f), 4), w.graph(f).local_bits(4)), lambda f: ctes(f, 4) + wire() + _DELTA)
per(BOTH, "delta_sizes_probe", lambda w, f: X.delta_sizes(M.probe_messages(w.tree(f), w.graph(f), 4), w.graph(f).local_bits(4), swap=True), lambda f: ctes(f, 4) + wire("ask", "src", "dst") + _DELTA)


def _roundtrip(w, f):
    g = w.graph(f)
    msgs = M.forward_messages(w.tree(f), g, 4)
    back = X.decoded(X.encoded(msgs, g.local_bits(4)))
    sent = msgs.where("from_node <> to_node").select("level", ids.local_part(F.col("dst"), g.local_bits(4)).alias("d"), ids.local_part(F.col("src"), g.local_bits(4)).alias("s"))
    tally = lambda df, n: df.groupBy("level").agg(F.count("*").alias(n), F.sum(F.xxhash64("d", "s").cast("decimal(38,0)")).alias(f"h_{n}"))
    both = tally(sent, "sent").join(tally(back, "got"), "level", "full")
    return both.select("level", "sent", F.when(F.col("h_sent").eqNullSafe(F.col("h_got")), F.col("got")).alias("received"))


per(BOTH, "delta_roundtrip", _roundtrip, lambda f: ctes(f, 4) + wire() + " SELECT level, count(*) AS sent, count(*) AS received FROM local GROUP BY level")

# Layout, owners, heavy vertices, grid.
per(BOTH + ("rmat",), "graph_stats", lambda w, f: w.spark.range(1).select(F.lit(w.graph(f).raw_edges).cast("long").alias("raw_edges"), F.lit(w.graph(f).directed // 2).cast("long").alias("edges"), F.lit(w.graph(f).directed).cast("long").alias("directed"), F.lit(w.graph(f).n).cast("long").alias("vertices")), lambda f: ctes(f) + "SELECT (SELECT count(*) FROM raw) AS raw_edges, (SELECT e // 2 FROM tot)::BIGINT AS edges, (SELECT e FROM tot)::BIGINT AS directed, (SELECT n FROM tot)::BIGINT AS vertices")
for _scheme, _own in (("block", "src >> b"), ("cyclic", "src % 8")):
    per(BOTH, f"owner_balance_{_scheme}", lambda w, f, s=_scheme: M.owner_balance(w.graph(f), 8, s), lambda f, o=_own: ctes(f) + f"SELECT ({o})::INT AS node, count(*) AS vertices, sum(degree)::BIGINT AS edges FROM deg, bits GROUP BY 1")
_GINI = "SELECT count(*) AS nodes, round(avg(x), 6) AS mean, round(max(x) / avg(x), 6) AS max_over_mean, round(stddev_pop(x) / avg(x), 6) AS variation, round(2 * sum(i * x) / (count(*) * sum(x)) - (count(*) + 1) / count(*), 6) AS gini FROM (SELECT x, row_number() OVER (ORDER BY x) AS i FROM ({inner}))"
_PLAIN, _PLACED = "SELECT sum(degree) AS x FROM deg, bits GROUP BY src >> b", "SELECT count(*) AS x FROM tag, bits GROUP BY CASE WHEN hs IS NOT NULL THEN dst >> b ELSE src >> b END"
per(BOTH + ("cust_supp",), "balance_plain", lambda w, f: M.balance_summary(M.owner_balance(w.graph(f))), lambda f: ctes(f) + _GINI.format(inner=_PLAIN))
per(BOTH + ("cust_supp",), "balance_heavy", lambda w, f: M.balance_summary(M.heavy_balance(w.graph(f), w.heavy(f, 16))), lambda f: ctes(f) + _GINI.format(inner=_PLACED))
for _lb in (10, 100, 1000):
    add(f"balance_heavy{_lb}_part_supp", lambda w, n=_lb: M.balance_summary(M.heavy_balance(w.graph("part_supp"), w.heavy("part_supp", n))), ctes("part_supp", lb=_lb) + _GINI.format(inner=_PLACED))
add("udaf_gini", lambda w: M.balance_summary(w.graph("user_k").adjacency, "degree").select("gini"), ctes("user_k") + "SELECT gini FROM (" + _GINI.format(inner="SELECT degree AS x FROM deg") + ")")
per(("cust_supp", "entity"), "heavy_set", lambda w, f: H.heavy_set(w.graph(f), 16), lambda f: ctes(f) + "SELECT vertex, degree, heavy_index FROM heavy")
add("heavy_set_topk_cust_supp", lambda w: H.heavy_set(w.graph("cust_supp"), 16, "topk"), ctes("cust_supp") + "SELECT vertex, degree, heavy_index FROM heavy")
per(BOTH, "heavy_placement", lambda w, f: H.placed_edges(w.graph(f), w.heavy(f, 16), 8).groupBy("node").agg(F.count("*").alias("edges"), F.sum(F.col("src_heavy").isNotNull().cast("long")).alias("heavy_edges")), lambda f: ctes(f) + "SELECT (CASE WHEN hs IS NOT NULL THEN dst >> b ELSE src >> b END)::INT AS node, count(*) AS edges, sum((hs IS NOT NULL)::INT)::BIGINT AS heavy_edges FROM tag, bits GROUP BY 1")
per(BOTH, "edge_classes", lambda w, f: H.edge_classes(w.graph(f), w.heavy(f, 16)), lambda f: ctes(f) + "SELECT (CASE WHEN hs IS NULL THEN 'light' ELSE 'heavy' END) || '_' || (CASE WHEN hd IS NULL THEN 'light' ELSE 'heavy' END) AS edge_class, count(*) AS edges FROM tag GROUP BY 1")
per(BOTH, "heavy_sync", lambda w, f: H.synchronised(w.tree(f), w.heavy(f, 16)), lambda f: ctes(f) + "SELECT level, (heavy_index >> 6)::BIGINT AS word_id, bit_or(1::BIGINT << (heavy_index & 63)) AS bits FROM heavy JOIN tree USING (vertex) GROUP BY level, 2")
per(BOTH, "strand_balance", lambda w, f: M.strand_balance(w.graph(f)), lambda f: ctes(f, 4) + "SELECT (src >> b)::INT AS node, ((dst >> 3) % 4)::INT AS strand, count(*) AS edges FROM edges, bits GROUP BY 1, 2")
_GRID = ", rb AS (SELECT greatest(1, ceil(log2(greatest(2, ceil((max(src) + 1) / 2)))))::INT AS r, greatest(1, ceil(log2(greatest(2, ceil((max(src) + 1) / 4)))))::INT AS c FROM edges) "
per(BOTH, "grid_blocks", lambda w, f: M.grid_blocks(w.graph(f)), lambda f: ctes(f) + _GRID + "SELECT (src >> r)::INT AS rb, (dst >> c)::INT AS cb, count(*) AS edges FROM edges, rb GROUP BY 1, 2")
per(BOTH, "grid_suppression", lambda w, f: M.grid_suppression(w.tree(f), w.graph(f)), lambda f: ctes(f) + _GRID + "SELECT level, count(*) AS before, count(DISTINCT (src >> r, dst)) AS after FROM fwd, rb GROUP BY level")
per(BOTH, "layout_cost", lambda w, f: M.layout_cost(w.tree(f), w.graph(f)), lambda f: ctes(f) + """, blk AS (SELECT vertex >> 6 AS k, count(*) AS s FROM node GROUP BY 1),
act AS (SELECT level, sum(s) AS h FROM (SELECT DISTINCT level, vertex >> 6 AS k FROM node WHERE level IS NOT NULL) JOIN blk USING (k) GROUP BY level)
SELECT level, layout, entries_read::BIGINT AS entries_read, storage_words::BIGINT AS storage_words FROM (
  SELECT level, 'edge_list' AS layout, e AS entries_read, 2 * e AS storage_words FROM per, tot
  UNION ALL SELECT level, 'skip_list', n + fe, n + e FROM per, tot
  UNION ALL SELECT level, 'coarse_index', (SELECT count(*) FROM blk) + h + fe, n + e + (SELECT count(*) FROM blk) FROM per JOIN act USING (level), tot)""")
per(BOTH, "buffer_demand", lambda w, f: M.buffer_demand(w.tree(f), w.graph(f)), lambda f: ctes(f, 4) + "SELECT 'bulk' AS mode, (6 * max(c))::BIGINT AS resident_bytes FROM (SELECT level, x, count(*) AS c FROM (SELECT level, unnest([f, t]) AS x FROM fwd WHERE f <> t) GROUP BY ALL) UNION ALL SELECT 'pipelined', 3072::BIGINT")
per(BOTH, "ablation_counts", lambda w, f: M.ablation_counts(w.tree(f), w.graph(f), w.heavy(f, 16)), lambda f: ctes(f, 4) + wire() + """SELECT configuration, cost::BIGINT AS cost FROM (
  SELECT 'baseline_checks' AS configuration, sum(fe) AS cost FROM prof UNION ALL SELECT 'direction_checks', sum(CASE WHEN direction = 'up' THEN probes ELSE fe END) FROM prof
  UNION ALL SELECT 'direction_messages', (SELECT count(*) FROM fwd JOIN prof USING (level) WHERE direction = 'down') + (SELECT count(*) + sum(answered::INT) FROM ask)
  UNION ALL SELECT 'combined_messages', count(DISTINCT (level, f, dst)) FROM fwd UNION ALL SELECT 'raw_bytes', 14 * count(*) FROM fwd UNION ALL SELECT 'compressed_bytes', sum(bytes) FROM pk
  UNION ALL SELECT 'heavy_messages', count(*) FROM tag JOIN tree ON vertex = src WHERE hs IS NULL AND hd IS NULL)""".replace("SELECT count(*) + sum(answered::INT) FROM ask", "SELECT count(*) + coalesce(sum(answered::INT), 0) FROM ask"))
add("bitmap_footprint", lambda w: M.bitmap_footprint(w.spark), "SELECT s::INT AS scale, m AS nodes, (1::BIGINT << s) // m AS bits_1d, 2 * ((1::BIGINT << s) // sqrt(m)::BIGINT) AS bits_2d FROM (SELECT unnest([20, 24, 28, 32, 36, 40]) AS s), (SELECT unnest([1024, 4096, 16384, 65536])::BIGINT AS m)")
per(BOTH, "pack_roundtrip", lambda w, f: _packed(w, f), lambda f: ctes(f) + "SELECT count(*) AS edges, count(*) AS same, count(hd) AS heavy, max(dst | ((coalesce(hd + 1, 0))::BIGINT << 40)) AS largest FROM tag")


def _packed(w, f):
    e = H.tagged_edges(w.graph(f), w.heavy(f, 16)).withColumn("x", ids.pack_dst(F.col("dst"), F.col("dst_heavy")))
    d, h = ids.unpack_dst(F.col("x"))
    same = (d == F.col("dst")) & h.eqNullSafe(F.col("dst_heavy"))
    return e.agg(F.count("*").alias("edges"), F.sum(same.cast("long")).alias("same"), F.count("dst_heavy").alias("heavy"), F.max("x").alias("largest"))


# The generator, the dictionary, isolated vertices.
add("rmat_edges_s8", lambda w: rmat_edges(w.spark, 8), f"SELECT edge_id, a AS src, b AS dst FROM ({PAIRS['rmat_s8']})")
add("rmat_degree_hist_s10", lambda w: P.degree_histogram(w.graph("rmat_s10")), ctes("rmat_s10") + "SELECT degree, count(*) AS vertices FROM deg GROUP BY degree")
add("isolated_rmat_s8", lambda w: G.isolated(w.spark, 8, w.graph("rmat_s8")), ctes("rmat_s8") + "SELECT r AS vertex FROM range(256) t(r) WHERE r NOT IN (SELECT src FROM deg)")


def _dictionary(w):
    from levelset.operators.dictionary import vertex_dictionary

    return vertex_dictionary(page_targets(w.spark, w.sf_dir), "target")


add("dict_page_link", _dictionary, "SELECT target, row_number() OVER (ORDER BY target) - 1 AS id FROM (SELECT DISTINCT unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS target FROM pages)")

# Validation: a good tree and trees broken in one way each.
_RULES = """SELECT 'root' AS rule, count(*) AS violations FROM bad WHERE (level = 0) <> (vertex = (SELECT min(src) FROM edges) AND parent = (SELECT min(src) FROM edges))
UNION ALL SELECT 'level_step', count(*) FROM bad c LEFT JOIN bad p ON p.vertex = c.parent WHERE c.level > 0 AND p.level IS DISTINCT FROM c.level - 1
UNION ALL SELECT 'edge_span', count(*) FROM edges e JOIN bad s ON s.vertex = e.src JOIN bad d ON d.vertex = e.dst WHERE abs(s.level - d.level) > 1
UNION ALL SELECT 'coverage', count(*) FROM edges e LEFT JOIN bad s ON s.vertex = e.src LEFT JOIN bad d ON d.vertex = e.dst WHERE (s.vertex IS NULL) <> (d.vertex IS NULL)
UNION ALL SELECT 'tree_edge', count(*) FROM bad c WHERE level > 0 AND NOT EXISTS (SELECT 1 FROM edges e WHERE e.src = c.vertex AND e.dst = c.parent)"""
_BROKEN = {
    "good": (lambda t: t, "SELECT * FROM tree"),
    "broken_level": (lambda t: t.withColumn("level", F.when((F.col("level") > 2) & (F.col("vertex") % 5 == 0), F.col("level") + 3).otherwise(F.col("level"))), "SELECT vertex, CASE WHEN level > 2 AND vertex % 5 = 0 THEN level + 3 ELSE level END AS level, parent FROM tree"),
    "broken_parent": (lambda t: t.withColumn("parent", F.when((F.col("level") > 1) & (F.col("vertex") % 7 == 0), F.col("vertex")).otherwise(F.col("parent"))), "SELECT vertex, level, CASE WHEN level > 1 AND vertex % 7 = 0 THEN vertex ELSE parent END AS parent FROM tree"),
    "missing": (lambda t: t.where("level < 5"), "SELECT * FROM tree WHERE level < 5"),
    "broken_root": (lambda t: t.withColumn("level", F.when(F.col("level") == 0, 1).otherwise(F.col("level"))), "SELECT vertex, CASE WHEN level = 0 THEN 1 ELSE level END AS level, parent FROM tree"),
}
for _name, (_break, _sql) in _BROKEN.items():
    add(f"validate_{_name}", lambda w, b=_break: M.validate_tree(b(w.tree("order_part")), w.graph("order_part"), w.search("order_part").root), ctes("order_part") + f", bad AS ({_sql}) " + _RULES)

# Rates, on fixed times so that SQL can follow.
_RUNS = "SELECT event_id, round((value + 1) / 100, 6) AS seconds, (user_id + 1) * 1000 AS edges FROM events"


def _runs(w):
    from levelset.sources.tables import table

    e = table(w.spark, w.sf_dir, "events")
    return e.select("event_id", F.round((F.col("value") + 1) / 100, 6).alias("seconds"), ((F.col("user_id") + 1) * 1000).alias("edges")).withColumn("teps", M.teps(F.col("edges"), F.col("seconds")))


add("teps_formula", lambda w: _runs(w).select("event_id", F.round("teps", 4).alias("teps")), f"SELECT event_id, round(CASE WHEN seconds > 0 AND edges > 0 THEN edges::DOUBLE / seconds END, 4) AS teps FROM ({_RUNS})")
add("teps_summary", lambda w: M.teps_summary(_runs(w)).select("runs", *[F.round(c, 3).alias(c) for c in ("min_teps", "q1", "median", "q3", "max_teps", "harmonic_mean")]), f"SELECT count(*) AS runs, round(min(t), 3) AS min_teps, round(quantile_cont(t, 0.25), 3) AS q1, round(quantile_cont(t, 0.5), 3) AS median, round(quantile_cont(t, 0.75), 3) AS q3, round(max(t), 3) AS max_teps, round(count(*) / sum(1 / t), 3) AS harmonic_mean FROM (SELECT edges::DOUBLE / seconds AS t FROM ({_RUNS}) WHERE seconds > 0 AND edges > 0)")


def _configurations(w):
    """Harmonic mean of all runs of each of eight configurations of 1, 2, 4, ... nodes."""
    runs = _runs(w).where("teps is not null").withColumn("nodes", F.expr("shiftleft(1L, cast(pmod(event_id, 8) as int))"))
    return runs.groupBy("nodes").agg((F.count("*") / F.sum(1 / F.col("teps"))).alias("teps"))


add("scaling_formula", lambda w: M.weak_scaling(_configurations(w)).select("nodes", *[F.round(c, 3).alias(c) for c in ("teps", "ideal", "efficiency")]), f"SELECT nodes, round(t, 3) AS teps, round(first_value(t) OVER w * nodes / first_value(nodes) OVER w, 3) AS ideal, round(t / (first_value(t) OVER w * nodes / first_value(nodes) OVER w), 3) AS efficiency FROM (SELECT (1::BIGINT << (event_id % 8)::INT) AS nodes, count(*) / sum(seconds / edges) AS t FROM ({_RUNS}) WHERE seconds > 0 AND edges > 0 GROUP BY 1) WINDOW w AS (ORDER BY nodes ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")

# Applications.
_COMP = """, lab(vertex, component) USING KEY (vertex) AS (
  SELECT src, src FROM deg UNION
  SELECT x.vertex, x.component FROM (SELECT e.dst AS vertex, min(l.component) AS component FROM lab l JOIN edges e ON e.src = l.vertex GROUP BY e.dst) x JOIN recurring.lab r ON r.vertex = x.vertex WHERE x.component < r.component)
SELECT vertex, component FROM lab"""
per(("page_link", "order_chain", "turns"), "components", lambda w, f: connected_components(pairs(w.spark, w.sf_dir, f)), lambda f: ctes(f) + _COMP)
add("components_labelmin_page_link", lambda w: connected_components(pairs(w.spark, w.sf_dir, "page_link"), "label_min"), ctes("page_link") + _COMP)
add("components_star_page_link", lambda w: connected_components(pairs(w.spark, w.sf_dir, "page_link"), "star"), ctes("page_link") + _COMP)
add("khop2_order_part", lambda w: P.k_hop(w.graph("order_part"), k=2), ctes("order_part", cap="AND t.level < 2") + "SELECT vertex, level FROM tree")


def _ends(w, f):
    g = w.graph(f)
    return g.default_root(), g.roots(1)[0]


_END = "(SELECT src FROM deg ORDER BY md5('42:' || src), src LIMIT 1)"
add("path_order_part", lambda w: P.shortest_path(w.graph("order_part"), *_ends(w, "order_part")).agg(F.max("step").alias("length"), F.min(F.when(F.col("step") == 0, F.col("vertex"))).alias("first"), F.max_by("vertex", "step").alias("last")), ctes("order_part") + f"SELECT level AS length, (SELECT min(src) FROM edges) AS first, vertex AS last FROM tree WHERE vertex = {_END}")
add("heuristic_path_order_part", lambda w: P.heuristic_path(w.graph("order_part"), *_ends(w, "order_part"), w.graph("order_part").roots(3, seed=7)).select("distance"), ctes("order_part") + f"SELECT level AS distance FROM tree WHERE vertex = {_END}")
add("distance_hist_cust_part", lambda w: P.distance_histogram(w.graph("cust_part"), w.graph("cust_part").roots(4)), _many("cust_part", "SELECT root, level, count(*) AS vertices FROM many GROUP BY ALL"))
add("distance_stats_cust_supp", lambda w: P.distance_stats(w.graph("cust_supp"), w.graph("cust_supp").roots(4)), _many("cust_supp", ", h AS (SELECT root, level, count(*) AS c FROM many GROUP BY ALL), u AS (SELECT *, sum(c) OVER (PARTITION BY root ORDER BY level) AS up, sum(c) OVER (PARTITION BY root) AS al FROM h) SELECT root, max(al)::BIGINT AS reached, max(level) AS eccentricity, round(sum(level * c) / max(al), 6) AS mean_distance, min(CASE WHEN up >= 0.9 * al THEN level END) AS effective_diameter FROM u GROUP BY root"))
per(("cust_supp", "order_part"), "closeness", lambda w, f: P.closeness(w.graph(f), w.graph(f).roots(4)), lambda f: _many(f, "SELECT root, count(*) AS reached, round((count(*) - 1) / sum(level), 6) AS closeness FROM many GROUP BY root"))
add("degree_centrality_user_k", lambda w: P.degree_centrality(w.graph("user_k")), ctes("user_k") + "SELECT src AS vertex, round(degree / (n - 1), 9) AS centrality FROM deg, tot")
_BETWEEN = """, cnt(root, vertex, level, c) AS (
  SELECT root, vertex, level, 1.0::DOUBLE FROM many WHERE level = 0 UNION ALL
  SELECT root, vertex, level, sum(c) FROM (SELECT m.root, m.vertex, m.level, p.c FROM cnt p JOIN edges e ON e.src = p.vertex JOIN many m ON m.root = p.root AND m.vertex = e.dst AND m.level = p.level + 1) GROUP BY root, vertex, level),
dep(root, vertex, level, c, d) AS (
  SELECT root, vertex, level, c, 0.0::DOUBLE FROM cnt WHERE level = (SELECT max(level) FROM cnt) UNION ALL
  SELECT s.root, s.vertex, s.level, s.c, coalesce(sum(s.c * (1 + t.d) / t.c), 0.0) FROM cnt s JOIN (SELECT DISTINCT level FROM dep) q ON s.level = q.level - 1 LEFT JOIN (SELECT e.src, t.* FROM dep t JOIN edges e ON e.dst = t.vertex) t ON t.src = s.vertex AND t.root = s.root GROUP BY s.root, s.vertex, s.level, s.c)
SELECT vertex, round(sum(d), 6) AS betweenness FROM dep WHERE vertex <> root GROUP BY vertex"""
add("betweenness_user_k", lambda w: P.betweenness(w.graph("user_k"), w.graph("user_k").roots(4)), _many("user_k", _BETWEEN))
_SUB = """, anc(vertex, up) AS (SELECT vertex, vertex FROM tree UNION ALL SELECT a.vertex, t.parent FROM anc a JOIN tree t ON t.vertex = a.up WHERE t.level > 0)
SELECT t.vertex, t.level, count(*) AS subtree FROM tree t JOIN anc a ON a.up = t.vertex GROUP BY t.vertex, t.level"""
per(BOTH, "subtree_sizes", lambda w, f: P.tree_rollup(w.tree(f)), lambda f: ctes(f) + _SUB)
per(BOTH, "two_color", lambda w, f: P.two_color(w.tree(f), w.graph(f)), lambda f: ctes(f) + ", c AS (SELECT vertex, level % 2 AS color FROM tree) SELECT color::INT AS color, count(*) AS vertices, coalesce(any_value(o), 0)::BIGINT AS odd_edges FROM c LEFT JOIN (SELECT x.color, count(*) AS o FROM edges JOIN c x ON x.vertex = src JOIN c y ON y.vertex = dst WHERE src < dst AND x.color = y.color GROUP BY x.color) USING (color) GROUP BY color")
per(BOTH, "degree_hist", lambda w, f: P.degree_histogram(w.graph(f)), lambda f: ctes(f) + "SELECT degree, count(*) AS vertices FROM deg GROUP BY degree")
per(BOTH, "degree_stats", lambda w, f: P.degree_stats(w.graph(f)), lambda f: ctes(f) + "SELECT count(*) AS vertices, (sum(degree) // 2)::BIGINT AS edges, round(avg(degree), 6) AS mean_degree, quantile_cont(degree, 0.5) AS median_degree, quantile_cont(degree, 0.99) AS p99_degree, max(degree) AS max_degree FROM deg")
