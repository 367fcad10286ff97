"""Queries of the experiment workloads: receive rules, channels, techniques added in turn, growth, memory, phases, further graphs."""

from __future__ import annotations

from pyspark.sql import functions as F

from levelset.operators import heavy as H
from levelset.operators import measures as M
from levelset.operators import search as S
from levelset.operators import variants as V
from levelset.operators import wire as X
from levelset.operators.components import connected_components
from levelset.plans.oracle import TREE, ctes, wire
from levelset.plans.queries import _COMP, BOTH, _searches, add, per
from levelset.sources.graphs import pairs

OP = "order_part"


def _inner(sql: str) -> str:
    """The CTEs of ``wire`` as a query of their own, which may stand beside others."""
    return "WITH " + sql.lstrip().lstrip(",")


# Searches of the remaining combinations, and of the derived graphs.
_searches("bfs_bulk_dirop", (OP, "rmat"), exchange="bulk", direction="auto")
_searches("bfs_uncombined", ("cust_part",), combine=False, direction="top_down")
_searches("bfs_staggered", (OP,), direction="bottom_up", probe_policy="staggered")
_searches("bfs_dirop", ("part_part", "user_succ", "doc_near", "knn8"), direction="auto")
per((OP,), "bfs_joined_dirop", lambda w, f: S.search(w.graph(f), bitmap_bits=0).tree, lambda f: ctes(f) + TREE)
add("heavy_set_threshold_cust_supp", lambda w: H.heavy_set(w.graph("cust_supp"), 30, "threshold"), ctes("cust_supp") + "SELECT src AS vertex, degree, (row_number() OVER (ORDER BY degree DESC, src) - 1)::INT AS heavy_index FROM deg WHERE degree >= 30")
add("components_peel_page_link", lambda w: connected_components(pairs(w.spark, w.sf_dir, "page_link"), "bfs_peel"), ctes("page_link") + _COMP)
per(("doc_near",), "components", lambda w, f: connected_components(pairs(w.spark, w.sf_dir, f)), lambda f: ctes(f) + _COMP)


def _observed_probes(policy):
    def query(w):
        log = S.search(w.graph(OP), direction="bottom_up", probe_policy=policy).levels
        return w.spark.createDataFrame([(x["level"], int(x.get("probes", 0))) for x in log], "level int, probes bigint")

    return query


_AHEAD = "SELECT level, (coalesce(lead(h) OVER w, 0) + left_ - coalesce(lead(fe) OVER w, 0))::BIGINT AS probes FROM (SELECT level, sum(degree) AS fe, any_value(e) - sum(sum(degree)) OVER (ORDER BY level) AS left_, sum({hit})::BIGINT AS h FROM facts, tot WHERE level IS NOT NULL GROUP BY level) WINDOW w AS (ORDER BY level)"
_STAG = "coalesce(" + " + ".join(f"least((pos - 1) // 4 + 1, ceil((degree - {s}) / 4.0))" for s in range(4)) + ", 0)"
for _policy, _hit in (("none", "degree"), ("first_hit", "coalesce(pos, 0)"), ("staggered", _STAG), ("round_trip", "coalesce(least(degree, ceil(pos / 4.0) * 4), 0)")):
    add(f"observed_probes_{_policy}_order_part", _observed_probes(_policy), ctes(OP) + _AHEAD.format(hit=_hit))

# Receive rules: what an owner does with a message.
per(BOTH, "receive_forward", lambda w, f: M.receive_forward(M.forward_messages(w.tree(f), w.graph(f), 4), w.tree(f)), lambda f: ctes(f) + "SELECT level, vertex, parent FROM tree WHERE level > 0")
per(BOTH, "receive_probe_hits", lambda w, f: M.receive_probe(M.probe_messages(w.tree(f), w.graph(f), 4), w.tree(f)), lambda f: ctes(f, 4) + "SELECT a.level, src AS vertex, dst AS parent FROM ask a JOIN tree t ON t.vertex = a.dst AND t.level = a.level")

# Messages among 16 owners, in scan order, and on channels of their own.
per((OP,), "message_counts16", lambda w, f: M.message_counts(w.tree(f), w.graph(f), 16), lambda f: ctes(f, 16) + """, every AS (
  SELECT fwd.level, 'forward' AS kind, f, t FROM fwd JOIN prof USING (level) WHERE direction = 'down'
  UNION ALL SELECT level, 'probe', f, t FROM ask UNION ALL SELECT level, 'response', f, t FROM ask WHERE answered)
SELECT level, kind, count(*) AS messages, sum((f = t)::INT)::BIGINT AS local, sum((f <> t)::INT)::BIGINT AS remote FROM every GROUP BY level, kind""")


def _scan_bytes(w, f):
    g = w.graph(f)
    return X.bytes_per_edge(M.forward_messages(w.tree(f), g, 16), g.local_bits(16), order="scan")


per(BOTH, "bytes_per_edge_scan16", _scan_bytes, lambda f: ctes(f, 16) + wire(order="s, d") + " SELECT level, sum(entries)::BIGINT AS edges, count(*) AS packets, sum(bytes)::BIGINT AS bytes, round(sum(bytes) / sum(entries), 6) AS bytes_per_edge FROM pk GROUP BY level")

_KINDS = """, down AS (SELECT fwd.* FROM fwd JOIN prof USING (level) WHERE direction = 'down'), answer AS (SELECT * FROM ask WHERE answered)"""
_CHANNELS = " UNION ALL ".join(
    f"SELECT level, '{kind}' AS kind, entries, packets, bytes FROM ({_inner(wire(source, d, s))} SELECT level, sum(entries)::BIGINT AS entries, count(*) AS packets, sum(bytes)::BIGINT AS bytes FROM pk GROUP BY level)"
    for kind, source, d, s in (("forward", "down", "dst", "src"), ("probe", "ask", "src", "dst"), ("response", "answer", "dst", "src"))
)
per(BOTH, "channel_bytes", lambda w, f: M.channel_bytes(w.tree(f), w.graph(f), 4), lambda f: ctes(f, 4) + _KINDS + _CHANNELS)


def _added(f):
    pk = lambda source, d="dst", s="src": f"(SELECT coalesce(sum(bytes), 0) FROM ({_inner(wire(source, d, s))} SELECT bytes FROM pk))"
    return (
        ctes(f, 4)
        + _KINDS
        + """, folded AS (SELECT level, f, t, min(src) AS src, dst FROM down GROUP BY level, f, t, dst),
light AS (SELECT x.* FROM folded x JOIN tag g ON g.src = x.src AND g.dst = x.dst WHERE g.hs IS NULL AND g.hd IS NULL),
lask AS (SELECT x.* FROM ask x JOIN tag g ON g.src = x.src AND g.dst = x.dst WHERE g.hs IS NULL AND g.hd IS NULL),
lanswer AS (SELECT * FROM lask WHERE answered)
"""
        + f"""SELECT step, technique, bytes::BIGINT AS bytes FROM (
  SELECT 0 AS step, 'plain' AS technique, 14 * count(*) AS bytes FROM fwd WHERE f <> t
  UNION ALL SELECT 1, 'coalescing', (SELECT sum(bytes) FROM ({_inner(wire(raw=True))} SELECT bytes FROM pk))
  UNION ALL SELECT 2, 'compression', {pk("fwd")}
  UNION ALL SELECT 3, 'direction', {pk("down")} + {pk("ask", "src", "dst")} + {pk("answer")}
  UNION ALL SELECT 4, 'combining', {pk("folded")} + {pk("ask", "src", "dst")} + {pk("answer")}
  UNION ALL SELECT 5, 'heavy set', {pk("light")} + {pk("lask", "src", "dst")} + {pk("lanswer")})"""
    )


per(BOTH, "ablation_in_turn", lambda w, f: M.ablation_in_turn(w.tree(f), w.graph(f), w.heavy(f, 16), 4), _added)

# Growth with the scale: balance of one- and two-dimensional layouts, and what a node must hold at once.
SCALES = (8, 9, 10)


def _growth(w):
    out = None
    for s in SCALES:
        g = w.graph(f"rmat_s{s}")
        for layout, nodes in (("1d", M.owner_balance(g, 8)), ("2d", V.grid_edges(g, 2, 4).groupBy("rb", "cb").agg(F.count("*").alias("edges")))):
            row = M.balance_summary(nodes).select(F.lit(s).alias("scale"), F.lit(layout).alias("layout"), "nodes", "max_over_mean")
            out = row if out is None else out.unionByName(row)
    return out


_GRID = ", rb AS (SELECT greatest(1, ceil(log2(greatest(2, ceil((max(src) + 1) / 2)))))::INT AS r, greatest(1, ceil(log2(greatest(2, ceil((max(src) + 1) / 4)))))::INT AS c FROM edges) "
_SUMMARY = "SELECT {s}::INT AS scale, '{kind}' AS layout, count(*) AS nodes, round(max(x) / avg(x), 6) AS max_over_mean FROM ({inner})"
_ONE, _TWO = "SELECT sum(degree) AS x FROM deg, bits GROUP BY src >> b", "SELECT count(*) AS x FROM edges, rb GROUP BY src >> r, dst >> c"
add("grid_growth_rmat", _growth, " UNION ALL ".join(f"SELECT * FROM ({ctes(f'rmat_s{s}')}{_GRID}{_SUMMARY.format(s=s, kind=kind, inner=inner)})" for s in SCALES for kind, inner in (("1d", _ONE), ("2d", _TWO))))

#: Bytes a node may hold, for the largest graph that fits.
BUDGET = 100_000


def _memory(w):
    out = None
    for s in SCALES:
        g = w.graph(f"rmat_s{s}")
        rows = M.buffer_demand(w.tree(f"rmat_s{s}"), g, 4).select(F.lit(s).alias("scale"), "mode", "resident_bytes", (F.col("resident_bytes") <= BUDGET).alias("fits"))
        out = rows if out is None else out.unionByName(rows)
    return out


_BULK = "SELECT {s}::INT AS scale, 'bulk' AS mode, (6 * max(c))::BIGINT AS resident_bytes, 6 * max(c) <= {budget} AS fits FROM (SELECT level, x, count(*) AS c FROM (SELECT level, unnest([f, t]) AS x FROM fwd WHERE f <> t) GROUP BY ALL) UNION ALL SELECT {s}::INT, 'pipelined', 3072::BIGINT, 3072 <= {budget}"
add("memory_bound_rmat", _memory, " UNION ALL ".join(f"SELECT * FROM ({ctes(f'rmat_s{s}', 4)}{_BULK.format(s=s, budget=BUDGET)})" for s in SCALES))


# Files: JSON, separated by tabs, and a bucketed table.
def _file(kind):
    def query(w):
        from levelset.sources.files import read_edges

        path = w.scratch(f"edges-{kind}")
        rows = pairs(w.spark, w.sf_dir, "turns").select("a", "b").write.mode("overwrite")
        rows.json(path) if kind == "json" else rows.option("sep", "\t").csv(path)
        return read_edges(w.spark, path, kind)

    return query


for _kind in ("json", "tsv"):
    from levelset.plans.oracle import PAIRS

    add(f"source_{_kind}_turns", _file(_kind), f"SELECT a::BIGINT AS a, b::BIGINT AS b FROM ({PAIRS['turns']})")


def _bucketed(w):
    from levelset.sources.files import write_adjacency

    name = f"levelset_sink_{w.digest}"
    write_adjacency(w.graph(OP).adjacency.select("src", "degree"), name, 8, path=w.scratch(name))
    return w.spark.table(name)


add("sink_bucketed_order_part", _bucketed, ctes(OP) + "SELECT src, degree FROM deg")


# Times: what stages did in each level, and rows that each layout read (no SQL can say either).
def _phases(w):
    return M.phase_times(S.search(w.graph(OP), direction="auto"))


add("phase_times_order_part", _phases)


def _layout_levels(w):
    rows = []
    for layout in ("edge_list", "skip_list", "coarse_index"):
        for x in S.search(w.graph(OP), direction="top_down", layout=layout, measure=True).levels:
            rows.append((layout, x["level"], int(x.get("rows_read", 0)), x["seconds"]))
    return w.spark.createDataFrame(rows, "layout string, level int, rows_read bigint, seconds double")


add("layout_levels_order_part", _layout_levels)
