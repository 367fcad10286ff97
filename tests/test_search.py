"""Searches: every strategy against the sequential reference, on worked examples, degenerate and random graphs."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from levelset.checkpoints import cut
from levelset.config import SearchConfig
from levelset.operators import search as S
from levelset.operators import variants as V
from levelset.operators.graph import build_graph, isolated, split_lists, both_ways
from levelset.operators.heavy import HeavySteps, heavy_search, heavy_set
from levelset.operators.measures import level_profile, probe_counts, pruning_summary, validate_tree
from levelset.session import loop_settings

CYCLE5 = [(0, 1), (1, 2), (2, 3), (3, 4), (4, 0)]
EXAMPLES = {
    "cycle5": (CYCLE5, 0),
    "star": ([(0, k) for k in range(1, 30)], 3),
    "path": ([(k, k + 1) for k in range(9)], 0),
    "two_cliques": ([(a, b) for base in (0, 10) for a in range(base, base + 5) for b in range(base, a)], 0),
    "diamond": ([(0, 1), (0, 2), (1, 3), (2, 3)], 0),
    "parallel": ([(0, 1), (0, 1), (1, 0)], 0),
    "word_edge": ([(63, 64), (64, 65), (65, 127), (127, 128), (63, 128)], 63),
    "loops": ([(0, 0), (0, 1), (1, 1)], 0),
}
STRATEGIES = {
    "top_down": lambda g, r: S.search(g, r, direction="top_down").tree,
    "bottom_up": lambda g, r: S.search(g, r, direction="bottom_up").tree,
    "bottom_up_none": lambda g, r: S.search(g, r, direction="bottom_up", probe_policy="none").tree,
    "auto": lambda g, r: S.search(g, r).tree,
    "mixed": lambda g, r: S.search(g, r, direction="mixed", pivot_degree=2).tree,
    "coarse_index": lambda g, r: S.search(g, r, direction="top_down", layout="coarse_index").tree,
    "bulk": lambda g, r: S.search(g, r, direction="top_down", exchange="bulk").tree,
    "grid": lambda g, r: V.grid_search(g, r).tree,
    "heavy": lambda g, r: heavy_search(g, r, lb=2).tree,
    "heavy_none": lambda g, r: heavy_search(g, r, lb=0).tree,
    "bitmap": lambda g, r: V.bitmap_search(g, r),
    "bit_matrix": lambda g, r: V.bit_matrix_search(g, r),
}


def graph_of(spark, pairs):
    return build_graph(spark.createDataFrame(pairs, "a bigint, b bigint"))


def rows(tree):
    return {r["vertex"]: (r["level"], r["parent"]) for r in tree.collect()}


@pytest.mark.parametrize("name", ["two_cliques", "word_edge"])
def test_strategies_agree_on_examples(spark, name):
    pairs, root = EXAMPLES[name]
    g = graph_of(spark, pairs)
    want = S.sequential_tree(pairs, root)
    for strategy, run in STRATEGIES.items():
        assert rows(run(g, root)) == want, strategy


@pytest.mark.parametrize("name", sorted(EXAMPLES))
def test_direction_choice_on_examples(spark, name):
    pairs, root = EXAMPLES[name]
    assert rows(S.search(graph_of(spark, pairs), root).tree) == S.sequential_tree(pairs, root)


def test_strategies_agree_on_a_random_graph(spark):
    r = random.Random(3)
    pairs = [(r.randrange(300), int(300 * r.random() ** 3)) for _ in range(1200)]
    root = pairs[0][1]
    want, g = S.sequential_tree(pairs, root), graph_of(spark, pairs)
    for strategy in ("top_down", "bottom_up", "auto", "mixed", "heavy", "grid", "bit_matrix"):
        assert rows(STRATEGIES[strategy](g, root)) == want, strategy


def test_worked_example_of_the_cycle(spark):
    """Levels 0,1,2,2,1; down, then up twice; 5 checks against 10, 4 of them needed."""
    g = graph_of(spark, CYCLE5)
    found = S.search(g, 0)
    assert rows(found.tree) == {0: (0, 0), 1: (1, 0), 4: (1, 0), 2: (2, 1), 3: (2, 4)}
    assert [x["direction"] for x in found.levels] == ["down", "up", "up"]
    s = pruning_summary(found.tree, g).first()
    assert (s["plain"], s["optimized"], s["factor"], s["redundant"]) == (10, 5, 2.0, 1)
    assert [r["edges_checked"] for r in level_profile(found.tree, g).orderBy("level").collect()] == [2, 3, 0]


def test_a_missing_root_is_an_error(spark):
    g = graph_of(spark, CYCLE5)
    with pytest.raises(ValueError):
        S.search(g, 99)
    with pytest.raises(ValueError):
        SearchConfig(direction="sideways")


def test_unreached_vertices_keep_nulls(spark):
    g = graph_of(spark, EXAMPLES["two_cliques"][0])
    rest = S.with_unreached(S.search(g, 0)).where("parent is null").collect()
    assert {r["vertex"] for r in rest} == set(range(10, 15)) and all(r["level"] is None for r in rest)


def test_construction_drops_loops_and_repeats(spark):
    g = graph_of(spark, [(0, 0), (0, 1), (1, 0), (0, 1), (2, 1)])
    assert (g.n, g.directed, g.raw_edges) == (3, 4, 5)
    assert {r["src"]: r["nbrs"] for r in g.adjacency.collect()} == {0: [1], 1: [0, 2], 2: [1]}
    assert {r["vertex"] for r in isolated(spark, 3, g).collect()} == {3, 4, 5, 6, 7}


def test_long_lists_are_split_into_strands(spark):
    star = spark.range(1, 101).select(F.lit(0).cast("long").alias("a"), F.col("id").alias("b"))
    parts = [r for r in split_lists(both_ways(star), 10).where("src = 0").collect()]
    assert len(parts) > 5 and sorted(x for r in parts for x in r["nbrs"]) == list(range(1, 101)) and all(r["degree"] == 100 for r in parts)


def test_a_down_level_has_one_exchange(spark):
    g = graph_of(spark, [(k, (k * 7) % 50) for k in range(50)])
    with loop_settings(spark):
        degree = g.adjacency.select(F.col("src").alias("vertex"), "degree")
        front = cut(degree.where("vertex in (1, 2, 3)").select("vertex", F.lit(0).alias("level"), F.lit(1).cast("long").alias("parent"), "degree"))
        front = front.unionByName(cut(degree.where("vertex = 4").select("vertex", F.lit(0).alias("level"), F.lit(1).cast("long").alias("parent"), "degree")))
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        try:
            fresh = S._claim(S.down_step(g, front, 1, SearchConfig())).join(front.select("vertex"), "vertex", "left_anti").join(degree, "vertex")
            plan = fresh._jdf.queryExecution().executedPlan().toString()
        finally:
            spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert plan.count("Exchange") == 1, plan


def test_each_rule_of_the_validator_fires(spark):
    g = graph_of(spark, [(k, k + 1) for k in range(6)] + [(0, 6)])
    t = S.search(g, 0).tree
    broken = lambda **c: validate_tree(t.withColumns({k: v for k, v in c.items()}), g, 0)
    count = lambda df: {r["rule"]: r["violations"] for r in df.collect() if r["violations"]}
    assert count(validate_tree(t, g, 0)) == {}
    assert "root" in count(broken(level=F.when(F.col("vertex") == 0, 1).otherwise(F.col("level"))))
    assert "level_step" in count(broken(level=F.when(F.col("vertex") == 3, 9).otherwise(F.col("level"))))
    assert "edge_span" in count(broken(level=F.when(F.col("vertex") == 3, 9).otherwise(F.col("level"))))
    assert "tree_edge" in count(broken(parent=F.when(F.col("vertex") == 3, F.lit(0).cast("long")).otherwise(F.col("parent"))))
    assert "coverage" in count(validate_tree(t.where("vertex <> 3"), g, 0))


def test_heavy_set_methods_agree(spark):
    g = graph_of(spark, [(0, k) for k in range(1, 9)] + [(1, k) for k in range(2, 9)] + [(2, 3)])
    as_rows = lambda m: [tuple(r) for r in heavy_set(g, 3, m).orderBy("heavy_index").collect()]
    assert as_rows("histogram") == as_rows("topk") == [(0, 8, 0), (1, 8, 1), (2, 3, 2)]
    assert heavy_set(g, 0).count() == 0


def test_several_roots(spark):
    g = graph_of(spark, CYCLE5)
    both = [sorted(map(tuple, S.search_many(g, [0, 2], mode=m).collect())) for m in ("batched", "sequential")]
    assert both[0] == both[1] and len(both[0]) == 10


def random_pairs(n=1200):
    r = random.Random(3)
    return [(r.randrange(300), int(300 * r.random() ** 3)) for _ in range(n)]


@pytest.mark.parametrize("limit", [1 << 22, 20])
def test_both_regimes_agree_where_lists_are_whole_or_cut(spark, limit):
    pairs = random_pairs()
    root, want = pairs[0][1], S.sequential_tree(pairs, pairs[0][1])
    g = build_graph(spark.createDataFrame(pairs, "a bigint, b bigint"), list_limit=limit)
    assert g.cut_lists == (limit == 20) and g.degrees.count() == g.n == len({v for p in pairs for v in p if p[0] != p[1]})
    joined, written, apart = {"bitmap_bits": 0}, {"driver_rows": 0, "index_literals": 0}, {"combine": False, "index_literals": 0}
    for options, direction in [(joined, "top_down"), (joined, "bottom_up"), (joined, "mixed"), (written, "auto"), (apart, "top_down"), ({"exchange": "bulk"}, "auto")]:
        assert rows(S.search(g, root, direction=direction, **options).tree) == want, (options, direction)
    for bits in (1 << 27, 0):
        assert rows(heavy_search(g, root, lb=8, bitmap_bits=bits, index_literals=0).tree) == want


@pytest.mark.parametrize("policy, counted", [("none", "none"), ("first_hit", "first"), ("staggered", "staggered"), ("round_trip", "inflight")])
def test_observed_probes_equal_the_counted_ones(spark, policy, counted):
    pairs = random_pairs()
    g = graph_of(spark, pairs)
    found = S.search(g, pairs[0][1], direction="bottom_up", probe_policy=policy)
    want = {r["level"]: r["probes"] for r in probe_counts(found.tree, g, counted).collect() if r["probes"]}
    assert {x["level"]: x["probes"] for x in found.levels if x.get("probes")} == want


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_an_up_level_moves_and_writes_no_lists(spark):
    g = graph_of(spark, random_pairs())
    with loop_settings(spark):
        steps = S.WordSteps(g, SearchConfig())
        steps.seen.add(np.arange(5)), steps.front.add(np.arange(5))
        up = steps.up()
        assert "Exchange" not in plan_of(up) and "Join" not in plan_of(up) and "nbrs" not in up.columns
        assert plan_of(steps.down()).count("Exchange") == 1
        lookup = plan_of(g.adjacency.where(S.literal_keys("src", np.array([1, 2, 3]))).select("src", "nbrs"))
    assert "PushedFilters: [In(src, [" in lookup and "ReadSchema: struct<src:bigint,nbrs:array<bigint>>" in lookup


def test_edges_with_a_heavy_end_are_not_exchanged(spark):
    g = graph_of(spark, random_pairs())
    with loop_settings(spark):
        steps = HeavySteps(g, SearchConfig(), 8)
        steps.front.add(steps.ids[:2]), steps.seen.add(steps.ids[:2])
        assert "Exchange" not in plan_of(steps.heavy_to_light()) and "Exchange" not in plan_of(steps.up())
        merged = plan_of(steps.to_heavy())  # partial minima only: at most lb rows a task
        assert merged.count("Exchange") == 1 and merged.index("partial_min") > merged.index("Exchange")
        assert plan_of(S._claim(steps.light_to_light())).count("Exchange") == 1
    assert steps.light.where(F.exists("nbrs", lambda x: x.isin(steps.ids.tolist()))).isEmpty()


def test_the_centre_of_a_star_has_no_list(spark):
    g = graph_of(spark, [(0, k) for k in range(1, 2000)] + [(5, 6)])
    with loop_settings(spark):
        steps = HeavySteps(g, SearchConfig(), 1)
        assert steps.light.agg(F.max(F.size("nbrs") + F.size("hnbrs"))).first()[0] == 2
    assert heavy_search(g, 7, lb=1).tree.groupBy("level").count().orderBy("level").collect() == [(0, 1), (1, 1), (2, 1998)]


def test_light_levels_of_the_coarse_index_read_few_rows(spark):
    chain = spark.range(40_000).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    g = build_graph(chain, row_group=4096)
    log = {layout: S.search(g, 0, direction="top_down", layout=layout, max_level=3, measure=True).levels for layout in ("edge_list", "skip_list", "coarse_index")}
    read = {layout: log[layout][1]["rows_read"] for layout in log}
    assert read["edge_list"] >= 2 * 40_000 and read["skip_list"] >= 40_001 and read["coarse_index"] < 20_000
