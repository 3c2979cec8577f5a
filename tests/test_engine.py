"""The samplers on literal instances and on the small tables."""

import math
import time
from collections import Counter
from fractions import Fraction
from itertools import product

import pytest
from pyspark.sql import functions as F

from evendraw import experiments
from evendraw.functions import rng as rg
from evendraw.functions.keep import Scratch, keep, kept, let_go, release_all
from evendraw.functions.lanes import at_once
from evendraw.functions.numeric import big
from evendraw.functions.prefix import running_total
from evendraw.operators import baselines, bounds, collect, cyclic, delta, descend, estimate, explore, learn, levels, measure, predicates, reverse
from evendraw.operators import stats as st
from evendraw.operators.descend import Rng
from evendraw.plans import sqlfront, topology
from evendraw.plans import workloads as wl
from evendraw.plans.model import JoinQuery, Rel
from evendraw.sources.views import VIEWS
from evendraw.streaming import events as ev

SF = "/root/testdata/sf0.001"


def size(q, root=None):
    return int(levels.join_size(q, topology.join_tree(q, root)).first()[0])


def test_worked_instance(spark):
    q = wl.worked(spark)
    tree = topology.join_tree(q, "r1")
    lv = levels.weigh(q, tree)
    weights = {a: {r[f"rid_{a}"]: r.W for r in lv.rows[a].collect()} for a in q.aliases}
    assert weights == {"r1": {0: 2, 1: 2, 2: 2}, "r2": {0: 2, 1: 2, 2: 1, 3: 1}, "r3": {0: 1, 1: 1, 2: 1, 3: 1}}
    assert lv.total == size(q) == 6
    s = st.edge_stats(q, tree)
    assert bounds.max_degree(tree, s).root == st.max_degree_product(tree, s) == 16
    assert bounds.agm(q, tree, s).root == 16
    # a cover's size as every tuple's weight would break the rule of the bounds
    literal = bounds.Bounds("literal", const={"r2": s["r2"]["size"] * s["r3"]["size"], "r3": s["r3"]["size"]}, root=16)
    assert bounds.check(levels.weigh(q, tree, literal, s)).agg(F.sum("violations")).first()[0] > 0


def probabilities(rows, weight_of, w0):
    """Exact outcome probabilities of the walk on the worked chain, by enumeration."""
    r1, r2, r3 = rows
    out = Counter()
    for i, (_, b) in enumerate(r1):
        for j, (b2, c) in enumerate(r2):
            for k, (c2, _) in enumerate(r3):
                if b == b2 and c == c2:
                    p = Fraction(1, w0) * weight_of(0, i)
                    p *= Fraction(weight_of(1, j), weight_of(0, i)) * Fraction(weight_of(2, k), weight_of(1, j))
                    out[i, j, k] += p
    return out


def test_probabilities_by_enumeration(spark):
    q = wl.worked(spark)
    rows = [[(r[1], r[2]) for r in q.rel[a].df.orderBy("rid").collect()] for a in q.aliases]
    exact = probabilities(rows, lambda lv, i: [[2, 2, 2, 0], [2, 2, 1, 1, 0], [1, 1, 1, 1]][lv][i], 6)
    assert set(exact.values()) == {Fraction(1, 6)} and len(exact) == 6
    most = probabilities(rows, lambda lv, i: [4, 2, 1][lv], 16)
    assert set(most.values()) == {Fraction(1, 16)}


@pytest.mark.parametrize("method", ["ew", "eo", "oe"])
def test_worked_frequencies(spark, method):
    q = wl.worked(spark)
    out = cyclic.sample(q, 6000, Rng(3), method, root="r1")
    counts = [r["count"] for r in out.df.groupBy(*descend.results(q)).count().collect()]
    assert len(counts) == 6 and sum(counts) == 6000
    assert sum((c - 1000) ** 2 / 1000 for c in counts) < measure.chi_square_limit(6)
    if method == "eo":
        assert abs(out.acceptance - 6 / 16) < 4 * math.sqrt(6 / 16 * 10 / 16 / out.walks)
    if method == "ew":
        assert out.acceptance == 1.0


def test_bound_example():
    assert bounds.agm_chain([10_000] * 3)[0] == 10**8
    assert bounds.heavy_light_3(10_000, 100, 100, 10) == 12_000_000
    assert bounds.agm_chain([7]) == (7, [0])
    assert bounds.agm_chain([3, 5]) == (15, [0, 1])
    for sizes in ([2, 9, 3, 8, 4], [5, 1, 1, 5], [3, 3, 3, 3, 3, 3]):
        best = min(math.prod(s for s, t in zip(sizes, pick, strict=True) if t) for pick in product((0, 1), repeat=len(sizes)) if pick[0] and pick[-1] and all(a or b for a, b in zip(pick, pick[1:], strict=False)))
        assert bounds.agm_chain(sizes)[0] == best


def chain(spark, tables):
    rels = {}
    for i, rows in enumerate(tables):
        rels[f"r{i}"] = (f"k{i} k{i + 1}", rows)
    return wl.literal(spark, rels, " ".join(f"r{i}.k{i + 1}=r{i + 1}.k{i + 1}" for i in range(len(tables) - 1)))


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_bounds_hold_on_random_bags(spark, seed):
    x, tables = seed, []
    for _ in range(4):
        rows = []
        for _ in range(25):
            x = (x * 1103515245 + 12345) % 2**31
            rows.append((x // 65536 % 4, x // 1024 % 4))
        tables.append(rows)
    q = chain(spark, tables)
    tree = topology.join_tree(q, "r0")
    s = st.edge_stats(q, tree)
    b = [bounds.max_degree(tree, s), bounds.agm(q, tree, s), bounds.heavy_light(q, tree, s, 5)]
    b.append(bounds.minimum(tree, q, b[0], b[1]))
    n = size(q)
    for x in b:
        lv = levels.weigh(q, tree, x, s, wtype="decimal(38,0)")
        assert bounds.check(lv).agg(F.sum("violations")).first()[0] == 0, x.kind
        assert x.root >= lv.total >= n
    low = bounds.Bounds("too low", const={a: 1 for a in tree.preorder()[1:]})
    fixed = bounds.repair(levels.weigh(q, tree, low, s, wtype="decimal(38,0)"))
    assert bounds.check(fixed).agg(F.sum("violations")).first()[0] == 0 and fixed.total >= n


def test_tightening(spark):
    q = wl.worked(spark)
    tree = topology.join_tree(q, "r1")
    s = st.edge_stats(q, tree)
    b, w0 = bounds.max_degree(tree, s), None
    for _ in range(4):
        lv = levels.weigh(q, tree, b, s, wtype="decimal(38,0)")
        assert w0 is None or lv.total <= w0
        w0 = lv.total
        for g in ("r3", "r2"):
            p = tree.parent[g]
            b = bounds.tighten(b, lv.rows[p].select(*tree.keys[g], F.col(f"T_{g}").alias("T")), g, tree.keys[g])
    assert w0 == 6


def test_trees_and_special_instances(spark):
    q = wl.branch3(spark)
    lv = levels.weigh(q, topology.join_tree(q, "t"), keep=True)
    assert {r.rid_t: r.W for r in lv.rows["t"].collect()} == {0: 30, 1: 30} and lv.total == 60
    every = descend.results_at(lv, spark.range(60).select(F.col("id").alias("rank")))
    assert every.select(*descend.results(q)).distinct().count() == 60
    back = descend.rank_of(lv, every.drop("rank").select(*descend.results(q)))
    assert sorted(r["rank"] for r in back.collect()) == list(range(60))
    big = wl.huge(spark, 10_000)
    assert size(big) == 10**20
    small = cyclic.sample(big, 20, Rng(1), "ew").df
    assert small.count() == 20
    hot = wl.hot_key(spark)
    out = cyclic.sample(hot, 1000, Rng(4), "ew", root="r1").df
    assert out.join(hot.rel["r2"].df, F.col("rid_r2") == F.col("rid")).filter("k = 0").count() > 850


def test_empty_and_edge_cases(spark):
    none = wl.literal(spark, {"a": ("x", [(1,)]), "b": ("x y", [(2, 1)]), "c": ("y", [(1,)])}, "a.x=b.x b.y=c.y")
    for method in ("ew", "eo", "oe"):
        assert cyclic.sample(none, 5, Rng(1), method).df.count() == 0
    assert size(none) == 0
    q = wl.worked(spark)
    assert cyclic.sample(q, 0, Rng(1)).df.count() == 0
    whole = cyclic.sample(q, 6, Rng(1), replace=False)
    assert whole.df.select(*descend.results(q)).distinct().count() == 6
    nulls = spark.createDataFrame([(0, 1), (1, None)], "rid long, x long")
    both = JoinQuery([Rel("a", nulls), Rel("b", nulls)], [(("a", "x"), ("b", "x"))])
    assert size(both) == 1
    with pytest.raises(ValueError):
        whole.distinct()
    with pytest.raises(ValueError):
        estimate.extreme()
    with pytest.raises(ValueError):
        JoinQuery([Rel("a", nulls)], [(("a", "x"), ("b", "x"))]).validate()


def test_shapes(spark):
    qy = wl.qy(spark, SF)
    assert not topology.is_acyclic(qy.attrs)
    names = {c.name for c in topology.cuts_by_relation(qy)}
    assert names == {f"remove {a}" for a in ("c1", "c2", "o1", "o2", "l1", "l2")}  # without the supplier a cycle is left
    assert len(topology.cuts_by_condition(qy)) == 7
    bow = wl.bow_tie(spark)
    cuts = topology.cuts_by_relation(bow)
    assert cuts and all(len(c.residual) == 2 for c in cuts)
    bag = wl.triangle_bag(spark)
    cut = next(c for c in topology.cuts_by_relation(bag) if c.residual == ("C",))
    assert cyclic.residual_max(bag, cut).first()[0] == 3
    assert topology.join_tree(wl.q3(spark, SF), "c").is_chain()
    assert not topology.join_tree(wl.star(spark, SF), "l").is_chain()
    with pytest.raises(ValueError):
        topology.join_tree(qy)
    assert len(topology.trees(wl.q3(spark, SF))) == 3


@pytest.mark.parametrize("gone", ["A", "B", "C"])
def test_all_cuts_give_the_same_distribution(spark, gone):
    q = wl.triangle_bag(spark)
    cut = next(c for c in topology.cuts_by_relation(q) if c.residual == (gone,))
    out = cyclic.sample(q, 900, Rng(5), "ew", cut)
    counts = [r["count"] for r in out.df.groupBy("rid_C").count().collect()]
    assert len(counts) == 3 and sum((c - 300) ** 2 / 300 for c in counts) < measure.chi_square_limit(3)


def test_bow_tie_and_conditions(spark):
    q = wl.bow_tie(spark)
    n = baselines.full_join(q).count()
    out = cyclic.sample(q, 500, Rng(6), "ew", topology.cuts_by_relation(q)[0])
    assert out.df.select(*descend.results(q)).distinct().count() == n
    by_condition = next(c for c in topology.cuts_by_condition(wl.triangle_bag(spark)))
    assert cyclic.sample(wl.triangle_bag(spark), 50, Rng(6), "ew", by_condition).df.count() == 50


def test_generators_do_not_depend_on_layout(spark):
    df = spark.range(1000)
    for mode in ("md5", "xx"):
        one = df.select("id", rg.draw(mode, F.lit(1), F.col("id")).alias("r"))
        two = df.repartition(13).select("id", rg.draw(mode, F.lit(1), F.col("id")).alias("r"))
        assert one.exceptAll(two).count() == 0
        u = df.agg(F.avg(rg.uniform(mode, F.lit(2), F.col("id")))).first()[0]
        assert abs(u - 0.5) < 0.05
    wide = df.select(rg.below("xx", big(10**25), F.lit(1), F.col("id"), wide=True).alias("r"))
    assert wide.filter("r < 0 or r >= 10000000000000000000000000").count() == 0
    with pytest.raises(ValueError):
        rg.draw("other", F.lit(1))


def test_same_sample_for_any_partitioning(spark):
    q = wl.q3(spark, SF)
    first = sorted(map(tuple, cyclic.sample(q, 50, Rng(8), "ew", root="c").df.select(*descend.results(q)).collect()))
    old = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "3")
    try:
        mixed = JoinQuery([Rel(r.alias, r.df.repartition(5)) for r in q.rels], q.equalities)
        assert sorted(map(tuple, cyclic.sample(mixed, 50, Rng(8), "ew", root="c").df.select(*descend.results(q)).collect())) == first
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", old)


def test_running_totals(spark):
    df = spark.range(500).select((F.col("id") % 3).alias("k"), F.col("id").alias("o"), (F.col("id") % 7).alias("v"))
    for chunks in (1, 5):
        out = running_total(df, ["k"], [F.col("o")], "v", "t", chunks)
        by_key = {}
        for r in out.collect():
            by_key.setdefault(r.k, []).append((r.t, r.t + r.v))
        for spans in by_key.values():
            spans.sort()
            assert spans[0][0] == 0 and all(a[1] <= b[0] or a == b or a[0] == b[0] for a, b in zip(spans, spans[1:], strict=False))
            assert max(e for _, e in spans) == sum(e - s for s, e in spans)


def test_chunks_keep_the_order(spark):
    """Totals by chunks are those of one window in the given order, hot keys or none."""
    df = spark.range(3000).select((F.col("id") % 10 > 0).cast("long").alias("k"), (F.col("id") * F.col("id") % 7919 * 4096 + F.col("id")).alias("o"), (F.col("id") % 7).alias("v")).repartition(7)
    for keys in (["k"], []):
        one, many = (sorted(map(tuple, running_total(df, keys, [F.col("o")], "v", "t", chunks).collect())) for chunks in (1, 9))
        assert one == many
    total, want = 0, []
    for k, o, v in sorted(map(tuple, df.collect()), key=lambda r: r[1]):
        want.append((k, o, v, total))
        total += v
    assert sorted(map(tuple, running_total(df, [], [F.col("o")], "v", "t", 9).collect())) == sorted(want)


@pytest.mark.parametrize("name, tables", [("bound_example", {"customer", "orders", "lineitem"}), ("fractional_cover", {"events"}), ("cover_by_simplex", {"orders", "lineitem", "events"}), ("ks_limit", {"lineitem"}), ("vc_sample_size", {"lineitem"}), ("worked_weights", {"region", "nation", "customer"}), ("worked_bounds", {"region", "nation", "customer"})])
def test_queries_read_tables(spark, monkeypatch, name, tables):
    """The small instances' queries work on given tables."""
    from evendraw import queries
    from evendraw.sources import views

    seen = []
    real = views.table
    for module in (views, queries):
        monkeypatch.setattr(module, "table", lambda s, d, t: seen.append(t) or real(s, d, t))
    assert queries.QUERIES[name](spark, SF).count() > 0 and tables <= set(seen)


def test_streams_put_out_tables(spark, tmp_path):
    """What a stream puts out lies in tables, not in the driver's memory; complete mode
    keeps the last batch only, append all."""
    for i in (0, 1):
        spark.sql(f"select id as event_id, timestamp_ntz'2024-01-01 00:00:00' as ts, id % 3 as user_id, 'click' as event_type, 1.0D as value, '{{}}' as props from range({i * 6}, {i * 6 + 6})").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = lambda: ev.event_stream(spark, str(tmp_path / "in"), "*.parquet")
    out = ev.run_to_end(ev.tumbling_degrees(stream()), "complete")
    assert {r.user_id: r.d for r in out.collect()} == {0: 4, 1: 4, 2: 4} and out.inputFiles()
    assert ev.run_to_end(stream().select("event_id"), "append").count() == 12


def test_truth_without_the_join(spark, monkeypatch):
    """What estimates and controls are held against comes from weights, not from the
    whole join."""
    from evendraw import queries

    monkeypatch.setattr(baselines, "full_join", lambda *a, **k: pytest.fail("the whole join was asked for"))
    assert not any(r.passes for r in queries.QUERIES["negative_controls"](spark, "/root/testdata/sf0.01").collect())
    assert all(r.within for r in queries.QUERIES["estimators_qx"](spark, "/root/testdata/sf0.01").collect())


def test_graph_is_made_once(spark):
    """The follower graph of a workload is kept: its rows are read, not made again."""
    q = wl.qt(spark, SF)
    assert all(q.rel[a].df.storageLevel.useMemory for a in q.aliases)
    assert sorted(map(tuple, q.rel["A"].df.select("src", "dst").collect())) == sorted(map(tuple, VIEWS["popular"](spark, SF).select("src", "dst").collect()))


def test_folded_cycle(spark):
    """QY without its cycle has the same results, and ranks number them all."""
    from evendraw import experiments

    q, same = wl.qy(spark, SF), experiments.folded_qy(spark, SF)
    lv = levels.weigh(same, topology.join_tree(same, "s"), keep=True)
    ranked = descend.rank_of(lv, baselines.full_join(q).select(*descend.results(same)))
    assert lv.total == 6354 and sorted(int(r["rank"]) for r in ranked.select("rank").collect()) == list(range(6354))


def test_two_relations(spark):
    q = wl.hot_key(spark)
    for made in (baselines.two_way_max_degree(q, 200, Rng(2)), baselines.two_way_weighted(q, 200, Rng(2)), baselines.two_way_hybrid(q, 200, Rng(2), 100)):
        assert made.df.count() == 200
    tree = topology.join_tree(q)
    framework = cyclic.sample(q, 200, Rng(2), "eo").df
    assert sorted(map(tuple, framework.collect())) == sorted(map(tuple, baselines.two_way_max_degree(q, 200, Rng(2)).df.select(*framework.columns).collect()))
    assert tree.root == "r1"


def test_reverse(spark):
    assert reverse.applicable(wl.q3(spark, SF))[2] == "l"
    assert reverse.applicable(wl.qx(spark, SF))[0] is False
    assert reverse.sample(wl.q3(spark, SF), "l", 300, Rng(1)).df.count() == 300


def test_measures(spark):
    assert abs(measure.ks_critical(10**6) - 0.001628) < 1e-6
    even = spark.range(1000).select(F.col("id").alias("rank"))
    assert measure.ks_statistic(even, 1000).first()["d"] < 1e-9
    low = spark.range(1000).select(F.floor(F.col("id") / 2).alias("rank"))
    assert measure.ks_statistic(low, 1000).first()["d"] > 0.45 and not measure.ks_passes(low, 1000)
    one = spark.range(1).select(F.lit(0).alias("rank"))
    assert abs(measure.ks_statistic(one, 4).first()["d"] - 0.75) < 1e-9
    assert measure.vc_sample_size(10, 0.1, 0.1) == math.ceil((10 + math.log(10)) / 0.1)


def test_exploration_distrusts_low_limits(spark):
    """Limits that are too low are found, dropped and counted, and the draws stay uniform."""
    q = wl.worked(spark)
    tree = topology.join_tree(q, "r1")
    from evendraw.functions.keep import Scratch

    low = {g: spark.createDataFrame([(2 if g == "r2" else 18, 100, 1.0, 1)], f"{tree.keys[g][0]} long, m long, mean double, B long") for g in ("r2", "r3")}
    ex = explore.Explorer(q, tree, Rng(9), low, Scratch(spark))
    seen = 0
    for _ in range(4):
        ex.start()
        _, bad = ex.draw_round(0, 200, spark)
        n = ex.distrust([bad])
        seen += n
        if not n:
            break
    assert seen >= 1 and ex.w0 == 6


def test_pilot_and_feedback(spark):
    q = wl.q3(spark, SF)
    tree = topology.join_tree(q, "c")
    pos = descend.position_index(q, tree, with_degrees=True)
    walked = explore.pilot(pos, descend.numbered(spark, 3000), Rng(1))
    stages = {r.stage: r.walks for r in measure.rejections(walked, q.aliases).collect()}
    assert sum(stages.values()) == 3000
    limits = explore.confidence_bounds(pos, walked)
    truth = levels.weigh(q, tree).summary["o"]
    joined = limits["o"].join(truth, tree.keys["o"])
    assert joined.filter("B < T_o").count() <= 0.01 * max(1, joined.count())
    shrunk = explore.feedback(limits["o"], tree.keys["o"], limits["o"].select(*tree.keys["o"], F.lit(1000).alias("n"), F.lit(100).alias("done")))
    assert shrunk.join(limits["o"].withColumnRenamed("B", "old"), tree.keys["o"]).filter("B > old").count() == 0


def test_updates_equal_a_rebuild(spark):
    q = wl.worked(spark)
    tree = topology.join_tree(q, "r1")
    w = delta.edge_weights(q, tree)
    changes = spark.createDataFrame([(7, 7, 26, 1), (0, 2, 18, -1)], "rid long, b long, c long, op int")
    after, q2 = delta.apply(q, tree, w, "r2", changes)
    fresh = delta.edge_weights(q2, tree)
    assert after.total.first()[0] == fresh.total.first()[0] == size(q2)
    for a in ("r2", "r3"):
        assert after.tables[a].exceptAll(fresh.tables[a]).count() == 0
    assert delta.touched(tree, "r3") == ["r3", "r2"]
    d = st.degrees(q.narrow("r2"), tree.keys["r2"])
    merged = delta.merge_degrees(d, spark.createDataFrame([(2, 1), (6, -1)], f"{tree.keys['r2'][0]} long, op int"), tree.keys["r2"])
    assert {r[0]: r.d for r in merged.collect()} == {2: 2, 5: 1, 6: 1, 7: 1}


def test_selections(spark):
    q = wl.qx(spark, SF)
    assert predicates.prefer_push(0.9, "ew") and not predicates.prefer_push(0.9, "eo")
    got = predicates.in_walk(q, {"n": F.col("n_nationkey") >= 5}, 100, Rng(1), "n").df
    assert got.filter("rid_n < 5").count() == 0 and got.count() == 100
    row = predicates.selectivity(q, q.filtered(n=F.col("n_nationkey") >= 5), "n").first()
    assert 0 < row.with_predicate < row.without == 2598


def test_sql_front(spark):
    views = {n: VIEWS[n](spark, SF) for n in ("customer", "orders", "lineitem")}
    q, what = sqlfront.parse(spark, "select c.c_name from customer c, orders o where c.c_custkey = o.o_custkey and o.o_totalprice > 1000 and c.c_acctbal < o.o_totalprice", views)
    assert what == [("c", "c_name")] and q.post is not None and q.rel["o"].where is not None
    out = sqlfront.sample(spark, "select c.c_name, o.o_orderkey from customer c, orders o where c.c_custkey = o.o_custkey", 10, views=views)
    assert out.columns == ["round", "walk", "c_c_name", "o_o_orderkey"] and out.count() == 10
    with pytest.raises(ValueError):
        sqlfront.parse(spark, "delete from t", views)


def test_estimates(spark):
    df = spark.range(4000).select((F.col("id") % 10).alias("v"), (F.col("id") % 2).alias("g"))
    assert abs(estimate.mean(df, F.col("v")).first()["estimate"] - 4.5) < 1e-9
    q = {r.p: r for r in estimate.quantiles(df, F.col("v"), [0.5]).collect()}[0.5]
    assert q.low <= q.value <= q.high
    assert sum(r.results for r in estimate.histogram(df, F.col("v"), 0, 10, 5, 1000.0).collect()) == pytest.approx(1000.0)
    assert {r.g: r.results for r in estimate.by_group(df, 100.0, ["g"]).collect()} == {0: 50.0, 1: 50.0}


def test_size_estimate_comes_free(spark):
    out = cyclic.sample(wl.q3(spark, SF), 400, Rng(12), "eo", root="c")
    half = 4 * math.sqrt(out.acceptance * (1 - out.acceptance) / out.walks) * out.w0
    assert abs(out.size_estimate - 6000) < half
    assert collect.where(out, F.col("rid_c") < 10).df.filter("rid_c >= 10").count() == 0


def test_graph_patterns(spark):
    edges = VIEWS["follows"](spark, SF)
    n = edges.alias("a").join(edges.alias("b"), F.col("a.dst") == F.col("b.src")).count()
    out = cyclic.wedge(edges, 100, Rng(1))
    assert out.w0 == n and out.df.count() == 100
    assert cyclic.path4(edges, 50, Rng(1)).df.count() == 50


def test_late_rows_are_dropped(spark, tmp_path):
    base = "2024-01-01 00:00:00"
    rows = [(i, f"2024-01-0{d} 0{i % 9}:00:00") for i, d in enumerate([1, 2, 3, 4])]
    make = lambda rs: spark.createDataFrame(rs, "event_id long, ts string").selectExpr("event_id", "cast(ts as timestamp_ntz) ts", "1L user_id", "'click' event_type", "0D value", "'{}' props")
    make(rows).coalesce(1).write.parquet(str(tmp_path / "in"))
    time.sleep(1.1)  # files come in order of their times
    # a batch's late rows are judged by the watermark of the batch before
    make([(50, "2024-01-04 05:00:00")]).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    time.sleep(1.1)
    make([(99, base)]).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = ev.event_stream(spark, str(tmp_path / "in"), "*.parquet")
    got = ev.run_to_end(ev.closed_windows(stream), "append")
    assert got.filter("start = timestamp_ntz'2024-01-01 00:00:00'").first()["n"] == 1


def test_degree_stream(spark, tmp_path):
    stream = ev.event_stream(spark, SF)
    q = ev.degree_tables(stream, ["user_id"], str(tmp_path / "d"), str(tmp_path / "c"))
    q.awaitTermination()
    want = st.degrees(spark.read.parquet(f"{SF}/events.parquet"), ["user_id"])
    assert ev.read_degrees(spark, str(tmp_path / "d"), ["user_id"]).exceptAll(want).count() == 0
    index = running_total(VIEWS["follows"](spark, SF), ["src"], [F.col("rid")], F.lit(1), "pos").withColumnRenamed("src", "user_id")
    joined = ev.run_to_end(ev.sampled_join(stream.select("event_id", "user_id"), index.select("user_id", "pos", "dst"), ["user_id"], 14), "append")
    assert 0 < joined.count() <= 1000


def test_queries_cover_all_rows(spark):
    from evendraw.queries import QUERIES

    got = {tuple(r) for r in QUERIES["result_at_q3"](spark, SF).collect()}
    assert got == {tuple(r) for r in QUERIES["rank_of_q3"](spark, SF).collect()} and len(got) == size(wl.q3(spark, SF))
    tiles = Counter(r.tile for r in QUERIES["win_ntile_lag"](spark, SF).collect())
    assert tiles == {i: 15 for i in range(1, 11)} and spark.read.parquet(f"{SF}/customer.parquet").count() == 150


def test_few_walks_accepted(spark):
    """Once a result is found, walks go on beyond max_walks until there are k."""
    one = lambda r, n: descend.numbered(spark, n, r).filter(F.pmod(F.xxhash64("round", "walk"), F.lit(400)) == 0)
    assert collect.collect(40, one, 400, max_walks=4_000).df.count() == 40
    with pytest.raises(RuntimeError):
        collect.collect(1, lambda r, n: one(r, n).filter("walk < 0"), 400, max_walks=4_000)


def test_common_bound_rejects_before_joins(spark):
    """A bound far above every weight: walks die before a join, and the same are accepted."""
    q = wl.q3(spark, SF)
    tree = topology.join_tree(q, "c")
    s = st.edge_stats(q, tree)
    b = bounds.agm(q, tree, s)
    assert set(b.const) == {"o"} and b.const["o"] == s["l"]["size"]
    lv = levels.weigh(q, tree, b, s, keep=True)
    walks = descend.numbered(spark, 400_000)
    got = {tuple(r) for r in descend.walk_down(lv, walks, Rng(3)).select("walk", *descend.results(q)).collect()}
    lv.bounds = bounds.Bounds("agm", b.table, {}, b.root)  # no common bound is known to the walk
    assert got == {tuple(r) for r in descend.walk_down(lv, walks, Rng(3)).select("walk", *descend.results(q)).collect()} and len(got) > 500
    out = baselines.by_bounds(q, 30_000, Rng(3), b, "c")
    assert out.df.count() == 30_000 and out.walks > 3_000_000


def test_training_rows_are_packed(spark):
    """A fit's steps read few parts, however many the rows came in."""
    kept = learn.packed(spark.range(25_000).repartition(64), 25_000)
    assert kept.rdd.getNumPartitions() == 3 and kept.is_cached and kept.count() == 25_000
    assert learn.packed(spark.range(5).filter("id < 0"), 0).count() == 0


def test_few_walks_index_what_they_reach(spark):
    """Small rounds draw as large ones do, without an index of whole relations; a held
    query's views and statistics are made once, for all methods."""
    q = wl.qx(spark, SF)
    held = cyclic.held(q)
    assert all(held.rel[a].df.is_cached for a in q.aliases) and cyclic.held(held) is held
    tree, walks, ids = topology.join_tree(held, "n"), descend.numbered(spark, 300), descend.results(q)
    stats = st.edge_stats(held, tree)
    assert st.edge_stats(held, tree) is stats and stats == st.edge_stats(q, tree)
    lv, pos = levels.weigh(held, tree, stats=stats, keep=True), descend.position_index(held, tree, stats, with_degrees=True)
    rows = lambda df: sorted(map(repr, df.collect()))
    got = descend.walk_down(lv, walks, Rng(5), descend.few(spark, 300)).select("walk", *ids)
    assert set(lv.guides) == {"n"} and len(rows(got)) == 300
    assert rows(got) == rows(descend.walk_down(lv, walks, Rng(5)).select("walk", *ids))
    many = descend.numbered(spark, 5000)
    got = rows(descend.walk_by_position(pos, many, Rng(5), scratch=descend.few(spark, 5000)).select("walk", *ids))
    assert got and got == rows(descend.walk_by_position(pos, many, Rng(5)).select("walk", *ids))
    cols = ["walk", *ids, "d_s", "d_c", "d_o", "d_l"]
    got = rows(explore.pilot(pos, walks, Rng(5), descend.few(spark, 300)).select(*cols))
    assert len(got) == 300 and got == rows(explore.pilot(pos, walks, Rng(5)).select(*cols))
    assert descend.few(spark, descend.FEW_WALKS + 1) is None


def test_rare_results_take_more_pilots(spark):
    """Where one walk in 2000 is completed, more are walked before a width is believed."""
    one = spark.range(2000).select(F.col("id").alias("rid"), F.col("id").alias("x"))
    two = spark.range(3).select(F.col("id").alias("rid"), F.lit(7).cast("long").alias("x"))
    q = JoinQuery([Rel("a", one), Rel("b", two)], [(("a", "x"), ("b", "x"))])
    cut = topology.Cut("none", "acyclic", q)
    for o in cyclic.orders(q, cut, 100):
        assert abs(o.size - 3) <= 3 * o.half_width + 1 and o.half_width < 1
    nothing = JoinQuery([Rel("a", one), Rel("b", two.withColumn("x", F.lit(-1).cast("long")))], q.equalities)
    assert all((o.size, o.half_width) == (0.0, 0.0) for o in cyclic.orders(nothing, topology.Cut("none", "acyclic", nothing), 1_000_000))


def test_fit_on_the_join_without_its_rows(spark, monkeypatch):
    """The fit on the whole join reaches the loss that Spark's reaches on its rows, whether
    customers are dealt over blocks or not, and never puts the whole join together."""
    q = wl.qml(spark, SF, "lineitem_ret")
    rows = learn.features(q, baselines.full_join(q)).cache()
    whole, n = learn.pipeline().fit(rows), rows.count()
    joined = []
    monkeypatch.setattr(learn, "full_join", lambda part: joined.append(len(part.rels)) or baselines.full_join(part))
    model = learn.fit_join(q)
    assert model.rows == n and max(joined) < len(q.rels)
    assert abs(model.loss - whole.stages[-1].summary().objectiveHistory[-1]) < 1e-3
    assert abs(model.accuracy(rows) - learn.accuracy(whole, rows)) < 0.01
    monkeypatch.setattr(learn, "BLOCK_PAIRS", 300)
    monkeypatch.setattr(learn, "BLOCK_ROWS", 500)
    left, right = learn.sides(q)
    labels = {w: sorted(r[0] for r in x.select(w).distinct().collect()) for x, found in ((left, learn.LEFT_WORDS), (right, learn.RIGHT_WORDS)) for w in found}
    wide2 = len(labels[learn.WORDS[2]]) + len(learn.RIGHT_NUMBERS)
    dealt = [learn._opened(r.asDict(), wide2) for r in learn.blocks(left, right, labels).collect()]
    assert len(dealt) > 20 and sum(int((b[4] - b[3]).sum()) for b in dealt) == n
    rows.unpersist()


def test_sampler_makes_weights_once(spark, monkeypatch):
    """Samples of several sizes share their weights and indexes, and are those drawn alone."""
    q, made, weigh = wl.q3(spark, SF), [], levels.weigh
    alone = {m: [cyclic.sample(q, k, Rng(8), m, root="c").df.select("round", "walk", *descend.results(q)).collect() for k in (20, 50)] for m in ("ew", "oe")}
    monkeypatch.setattr(cyclic, "weigh", lambda *a, **k: made.append(1) or weigh(*a, **k))
    for m, want in alone.items():
        draw = cyclic.sampler(q, Rng(8), m, root="c")
        assert [sorted(draw(k).df.select("round", "walk", *descend.results(q)).collect()) for k in (20, 50)] == [sorted(x) for x in want]
    assert len(made) == 1


def test_relations_are_kept_for_all_methods(spark):
    """The workloads on orders share one copy of their relations, which stays when a
    method's indexes go."""
    release_all()
    made, seconds = experiments._shared(spark, SF)
    first = kept()
    for n in ("q3", "qx", "qy"):
        q, took = experiments._held(spark, SF, n, made, seconds)
        assert all(any(r.df is df for df in made.values()) and r.df.is_cached for r in q.rels) and 0 < took <= sum(seconds.values())
        assert cyclic.held(q) is q and q.attrs == wl.ALL[n](spark, SF).attrs
    levels.weigh(q.subset(["c1", "o1", "l1"]), topology.join_tree(q.subset(["c1", "o1", "l1"]), "c1"), keep=True)
    assert kept() > first
    release_all(since=first)
    assert kept() == first and all(df.is_cached for df in made.values())


def test_cuts_share_indexes(spark, monkeypatch):
    """Cuts are scored from statistics counted in one job and from one index for each
    relation and key, with the estimates of indexes of their own."""
    q, made, jobs = wl.qs(spark, SF), [], []
    cuts = topology.cuts_by_relation(q) + topology.cuts_by_condition(q)
    want = []
    for c in cuts:
        pos = descend.position_index(c.skeleton, topology.join_tree(c.skeleton), with_degrees=True)
        m = 1 if c.kind == "condition" else cyclic.residual_max(q, c).first()[0]
        want.append((c.name, m, explore.size_estimate(pos, explore.pilot(pos, descend.numbered(spark, 2000), Rng(7))).first()["estimate"]))
        assert st.stats_of([(c.skeleton, pos.tree)]) == [pos.stats]
    total, stats = descend.running_total, st._collected
    monkeypatch.setattr(descend, "running_total", lambda *a, **k: made.append(1) or total(*a, **k))
    monkeypatch.setattr(st, "_collected", lambda parts: jobs.append(len(parts)) or stats(parts))
    got = [(s.cut.name, s.m, s.size) for s in cyclic.score_cuts(q, cuts, "walk")]
    assert [x[:2] for x in got] == [x[:2] for x in want] and all(math.isclose(x[2], y[2], rel_tol=1e-9) for x, y in zip(got, want, strict=True))
    assert len(made) <= 6 < len(cuts) and len(jobs) == 1  # follows and popular from the root, by src and by dst


def test_untrusted_edges_are_counted_once(spark, monkeypatch):
    """Where no key is trusted, exploration counts the edge once and looks its counts up at
    later levels and for other samples; the draws are those that count anew."""
    q, scratch = cyclic.held(wl.q3(spark, SF)), Scratch(spark)
    tree = topology.join_tree(q, "c")
    none = {g: spark.range(0).select(*[F.col("id").alias(k) for k in tree.keys[g]], *[F.col("id").alias(x) for x in ("m", "B")], F.col("id").cast("double").alias("mean")) for g in ("o", "l")}
    assert explore.trusted(none, scratch) == {}
    drawn = lambda limits, counts: explore.Explorer(q, tree, Rng(5), limits, scratch, counts=counts).run(lambda one, w0: collect.collect(40, one, w0))
    rows = lambda out: sorted(map(tuple, out.df.select("round", "walk", *descend.results(q)).collect()))
    want, counts, asked = drawn(none, {}), {}, []
    monkeypatch.setattr(explore, "exact_below", lambda *a: asked.append(a))
    one, two = drawn({}, counts), drawn({}, counts)
    assert rows(one) == rows(two) == rows(want) and len(rows(want)) == 40 and one.w0 == want.w0 == size(q, "c")
    assert not asked and set(counts) == {"o", "l"}


def test_whole_indexes_draw_the_same(spark):
    """Indexes of whole relations, made before any sample, give the samples of small ones."""
    q = cyclic.held(wl.q3(spark, SF))
    for m in ("ew", "eo"):
        a, b = (cyclic.sampler(q, Rng(8), m, root="c", indexed=i) for i in (False, True))
        for k in (20, 50):
            one, two = (sorted(map(tuple, x(k).df.select("round", "walk", *descend.results(q)).collect())) for x in (a, b))
            assert one == two and len(one) == k


def test_side_by_side(spark):
    """Tasks give their results in order, each lets go of its own, and the truth of QY's
    acceptance comes from the relations that are there."""
    stays, made = keep(spark.range(7)), experiments._shared(spark, SF)[0]

    def task(i):
        with let_go():
            df = keep(spark.range(100 + i))
            return df.count(), df

    done = at_once([lambda i=i: task(i) for i in range(9)])
    assert [n for n, _ in done] == [100 + i for i in range(9)]
    assert stays.is_cached and not any(df.is_cached for _, df in done)
    pair = [(q, topology.join_tree(q, "c")) for q in (wl.q3(spark, SF, cache=made), wl.q3(spark, SF, cache=made))]
    got = st.stats_of(pair)
    assert all(st.edge_stats(*p) is s for p, s in zip(pair, got, strict=True)) and got[0] == got[1]
    assert size(experiments.folded_qy(spark, SF, made), "s") == size(experiments.folded_qy(spark, SF), "s")
