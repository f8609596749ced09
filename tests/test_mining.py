"""Golden trace, cross-method equality, bounds, edges, certificates."""

import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from lodestrata.model import TooManyPatterns, absolute_minsup
from lodestrata.operators import prepare, rules
from lodestrata.operators.antichain import drop_covered, maximal_only, maximal_sets, subset_join
from lodestrata.operators.bounds import bound_support, child_bounds, child_bounds_column, drop, lb_many, lb_one
from lodestrata.operators.counting import count_itemsets, count_nodes, count_pairs
from lodestrata.operators.encode import encode
from lodestrata.plans import metrics
from lodestrata.plans.certify import certify, minimal_transversals
from lodestrata.plans.constraints import Exclude, MinLength, MustContain
from lodestrata.plans.groups import mine_local, mine_per_group
from lodestrata.plans.levelwise import mine_levelwise
from lodestrata.plans.lookahead import mine_longest, mine_maximal
from lodestrata.plans.twoway import mine_two_way


def frame(spark, sets):
    return spark.createDataFrame([(k, x) for k, s in enumerate(sets) for x in s] or [], "tid bigint, item string")


def brute(sets, minsup):
    """All frequent sets by enumeration."""
    items = sorted({x for s in sets for x in s})
    out = {}
    for k in range(1, len(items) + 1):
        level = {c: n for c in combinations(items, k) if (n := sum(set(c) <= set(s) for s in sets)) >= minsup}
        if not level:
            break
        out |= level
    return out


def maximal(frequent):
    return {s: n for s, n in frequent.items() if not any(set(s) < set(t) for t in frequent)}


def got(result):
    return {tuple(s): n for s, n in result.label_sets()}


TINY = ["abcd", "abcd", "abc", "ace", "bde"]


def random_sets(seed, n=24, items="abcdefgh", p=0.55):
    rng = random.Random(seed)
    return ["".join(x for x in items if rng.random() < p) or "a" for _ in range(n)]


def test_golden_trace(spark):
    r = mine_maximal(frame(spark, TINY), 2)
    assert got(r) == {("e",): 2, tuple("abcd"): 2}
    assert r.labels == ["e", "d", "a", "b", "c"]
    assert (r.passes, r.nodes_counted) == (3, 5)
    assert mine_maximal(frame(spark, TINY), 2, bounds=False).nodes_counted == 7
    assert len(brute(TINY, 2)) == 16


@pytest.mark.parametrize("options", [{}, {"bounds": False}, {"order": "static"}, {"order": "initial"}, {"pass2": "full"}, {"superset": "own"}, {"superset": "known"}, {"superset": "none"}, {"root_bounds": True}, {"collapse": True}, {"state": "frames"}])
def test_switches_agree_with_brute_force(spark, options):
    for seed in (1, 2):
        sets = random_sets(seed)
        r = mine_maximal(frame(spark, sets), 5, **options)
        assert got(r) == maximal(brute(sets, 5))
        assert r.passes <= r.longest + 1


def test_baselines_agree(spark):
    sets = random_sets(3)
    frequent, tx = brute(sets, 5), frame(spark, sets)
    assert got(mine_levelwise(tx, 5)) == frequent
    for r in (mine_levelwise(tx, 5, output="maximal"), mine_levelwise(tx, 5, output="maximal", bounds=True), mine_levelwise(tx, 5, output="maximal", grouped_index=True), mine_two_way(tx, 5)):
        assert got(r) == maximal(frequent)
    top = max(map(len, frequent))
    assert got(mine_longest(tx, 5)) == {s: n for s, n in frequent.items() if len(s) == top}
    assert got(mine_two_way(tx, 5, max_long_sets=1)) == maximal(frequent)


@pytest.mark.parametrize("sets,minsup,expected", [
    (["abc"] * 10, 10, {tuple("abc"): 10}), (["abc"] * 10, 11, {}), (["a", "b", "c"], 1, {("a",): 1, ("b",): 1, ("c",): 1}), (["ab", "b"], 2, {("b",): 2}), (["a"], 1, {("a",): 1}), ([], 3, {}),
])
def test_edges(spark, sets, minsup, expected):
    tx = frame(spark, sets)
    for options in ({}, {"pass2": "full"}, {"state": "frames"}):
        assert got(mine_maximal(tx, minsup, **options)) == expected
    assert got(mine_levelwise(tx, minsup, output="maximal")) == expected
    assert got(mine_two_way(tx, minsup)) == expected


def test_dirty_items(spark):
    from lodestrata.operators.itemize import itemize_baskets

    rows = spark.createDataFrame([(1, "x,y"), (1, "x,y"), (1, None), (1, ""), (1, "é"), (2, "x,y"), (2, "é"), (None, "q")], "t bigint, i string")
    r = mine_maximal(itemize_baskets(rows, "t", "i"), 2)
    assert [tuple(x) for x in r.to_frame().collect()] == [("x\\,y,é", 2, 2)]


def test_minsup_rounds_exactly():
    assert absolute_minsup(0.1, 30) == 3 and absolute_minsup("7%", 100) == 7 and absolute_minsup("0.005", 14743) == 74 and absolute_minsup(5, 9) == 5
    with pytest.raises(ValueError):
        absolute_minsup(0, 9)


def test_bounds_are_valid():
    rng = random.Random(4)
    for _ in range(200):
        rows = [{x for x in range(6) if rng.random() < 0.7} for _ in range(30)]
        sup = lambda s: sum(set(s) <= r for r in rows)
        small = set(rng.sample(range(6), 2))
        large = small | {rng.choice(sorted(set(range(6)) - small))}
        rest = sorted(set(range(6)) - large)
        i = rest[0]
        assert drop(sup(large), sup(large | {i})) <= drop(sup(small), sup(small | {i}))
        assert lb_one(sup(large), drop(sup(small), sup(small | {i}))) <= sup(large | {i})
        assert lb_many(sup(large), [drop(sup(small), sup(small | {j})) for j in rest]) <= sup(large | set(rest))
        c = tuple(sorted(rng.sample(range(6), 4)))
        known = {s: sup(s) for k in (2, 3) for s in combinations(c, k)}
        lb, ub = bound_support(c, known, known)
        assert lb <= sup(c) <= ub
        ordered = max(known[tuple(x for x in c if x != i)] - (known[tuple(x for x in c if x not in (i, j))] - known[tuple(x for x in c if x != j)]) for i in c for j in c if i != j)
        assert lb == max(0, ordered)
        tail = [sup(small | {j}) for j in rest]
        b = child_bounds(sup(small), tail)
        assert all(b[1:] >= b[:-1]) and b[-1] == tail[-1]


def test_child_bounds_column(spark):
    df = spark.createDataFrame([(10, [7, 8, 9])], "h bigint, s array<bigint>")
    assert df.select(child_bounds_column(F.col("h"), F.col("s"))).first()[0] == child_bounds(10, [7, 8, 9]).tolist() == [4, 7, 9]


def test_counting_plans(spark):
    sets = random_sets(5, 200)
    data = encode(frame(spark, sets), 1)
    nodes = [((0,), (1, 2, 3)), ((1, 2), (3, 4)), ((2,), ())]
    full, tails = count_nodes(data.blocks, nodes)
    sup = lambda s: sum({data.labels[i] for i in s} <= set(r) for r in sets)
    assert full.tolist() == [sup(h + t) for h, t in nodes]
    assert [t.tolist() for t in tails] == [[sup(h + (i,)) for i in t] for h, t in nodes]
    assert count_itemsets(data.blocks, [(0, 3), (1, 2, 4)]).tolist() == [sup((0, 3)), sup((1, 2, 4))]
    assert count_pairs(data.blocks, 4)[1].tolist() == [sup((1, 2)), sup((1, 3))]
    data.release()


def test_antichain_frames(spark):
    sets = [[1, 2], [1, 2, 3], [4], [2, 3], [4], [5, 6]]
    df = spark.createDataFrame([(s,) for s in sets], "itemset array<int>")
    assert sorted(tuple(r[0]) for r in maximal_only(df).collect()) == sorted(maximal_sets(map(tuple, sets))) == [(1, 2, 3), (4,), (5, 6)]
    front = spark.createDataFrame([([1], [2], 3), ([4], [5], 3)], "head array<int>, tail array<int>, head_support bigint")
    assert [r["head"] for r in drop_covered(front, df).collect()] == [[4]]
    pairs = subset_join(df, df, strict=True, how="inner").collect()
    assert {(tuple(r[0]), tuple(r[1])) for r in pairs} == {((1, 2), (1, 2, 3)), ((2, 3), (1, 2, 3))}
    plan = subset_join(df, df)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan


def test_certificate(spark):
    sets = random_sets(6)
    tx = frame(spark, sets)
    r = mine_maximal(tx, 5)
    assert certify(tx, r) == {"antichain": True, "sound": True, "complete": True}
    r.sets.pop(next(iter(r.sets)))
    assert not certify(tx, r)["complete"]
    assert sorted(map(sorted, minimal_transversals([frozenset("ab"), frozenset("bc")]))) == [["a", "c"], ["b"]]


def test_constraints(spark):
    sets = random_sets(7)
    tx, frequent = frame(spark, sets), brute(sets, 5)
    best = maximal(frequent)
    assert got(mine_maximal(tx, 5, constraints=(MinLength(4),))) == {s: n for s, n in best.items() if len(s) >= 4}
    assert got(mine_maximal(tx, 5, constraints=(MustContain(["a"]),))) == {s: n for s, n in best.items() if "a" in s}
    assert got(mine_maximal(tx, 5, constraints=(Exclude(["a", "b"]),))) == maximal(brute(["".join(set(s) - set("ab")) for s in sets], 5))


def test_longest_levels_and_resume(spark, tmp_path):
    from lodestrata.plans.constraints import LongestLevels

    sets = random_sets(13)
    tx, best = frame(spark, sets), maximal(brute(sets, 5))
    top = max(map(len, best))
    assert got(mine_maximal(tx, 5, constraints=(LongestLevels(2),))) == {s: n for s, n in best.items() if len(s) >= top - 1}
    whole = mine_maximal(tx, 5, run_dir=str(tmp_path / "run"))
    assert got(whole) == best and whole.passes > 2
    import shutil

    shutil.rmtree(tmp_path / "run" / f"pass={whole.passes}")
    again = mine_maximal(tx.limit(0), 5, run_dir=str(tmp_path / "run"), resume=True)
    assert got(again) == best and again.passes == whole.passes and len(again.log.rows) <= 2


def test_pattern_frames(spark):
    rows = spark.createDataFrame([("w", 1, 5, "a"), ("w", 2, 4, "a,b"), ("v", 2, 3, "c,d")], "workload string, n_items bigint, support bigint, itemset string")
    assert rules.pattern_stats(rows).count() == 6 and rules.pattern_stats(rows, "cube").count() == 8 and rules.pattern_stats(rows, "sets").count() == 4
    assert [r["part"] for r in rules.support_ntiles(rows, 3).orderBy("part").collect()] == [1, 2, 3]
    assert rules.top_per_length(rows, 1).count() == 2
    assert {(r["itemset"], r["side"]) for r in rules.symmetric_difference(rows.limit(2), rows.where("n_items = 2")).collect()} >= {("c,d", "right")}
    assert rules.longest_length(rows) == 2 and rules.length_histogram(rows).count() == 2
    r = mine_maximal(frame(spark, TINY), 2)
    rules.as_view(r, "tiny")
    assert spark.table("mfi_tiny").count() == 2
    trend = metrics.pass_trends(metrics.pass_log_frame(spark, r)).orderBy("pass").collect()
    assert trend[-1]["nodes_so_far"] == r.nodes_counted


def test_guard(spark):
    with pytest.raises(TooManyPatterns):
        mine_maximal(frame(spark, random_sets(8)), 3, max_nodes=2)


def test_rules_and_membership(spark):
    sets = random_sets(9)
    tx, frequent = frame(spark, sets), brute(sets, 6)
    r = mine_maximal(tx, 6, keep_counts=True)
    assert {tuple(x["itemset"].split(",")): x["support"] for x in rules.all_frequent(tx, r).collect()} == frequent
    want = {(",".join(sorted(set(s) - {x})), x): (n, n / frequent[tuple(sorted(set(s) - {x}))]) for s, n in frequent.items() if len(s) > 1 for x in s}
    want = {k: v for k, v in want.items() if v[1] >= 0.8}
    have = {(x["antecedent"], x["consequent"]): (x["support"], x["confidence"]) for x in rules.rules_complete(tx, r, 0.8).collect()}
    assert have == want
    for x in rules.rules_from_nodes(r, 0.8).collect() + rules.rules_sampled(tx, r, 20).collect():
        if x["confidence"] >= 0.8:
            assert want[x["antecedent"], x["consequent"]] == (x["support"], x["confidence"])
    queries = [["a", "b"], ["a", "zz"], list("abcdefgh")]
    q = spark.createDataFrame([(x,) for x in queries], "itemset array<string>")
    assert {tuple(x[0]): x[1] for x in rules.is_frequent(r, q).collect()} == {tuple(x): tuple(x) in frequent for x in queries}
    assert {tuple(x[0]): x[1] for x in rules.support_of(tx, q).collect()} == {tuple(x): sum(set(x) <= set(s) for s in sets) for x in queries}
    with pytest.raises(TooManyPatterns):
        rules.all_frequent(tx, r, limit=2)


def test_groups(spark):
    a, b = random_sets(10), random_sets(11)
    df = spark.createDataFrame([(g, k, x) for g, sets in (("p", a), ("q", b)) for k, s in enumerate(sets) for x in s], "g string, tid bigint, item string")
    have = {}
    for r in mine_per_group(df, "g", 6).collect():
        have.setdefault(r["g"], {})[tuple(r["itemset"].split(","))] = r["support"]
    assert have == {"p": maximal(brute(a, 6)), "q": maximal(brute(b, 6))}
    assert mine_local([], 2) == {}


def test_measures(spark):
    tx = frame(spark, random_sets(12))
    base = metrics.time_run("random", "lookahead", 5, lambda: mine_maximal(tx, 5))
    m = metrics.measures(base)
    assert m["patterns"] == len(base.result.sets) and m["passes"] <= m["longest"] + 1 and metrics.passes_within_bound(base)
    table = metrics.ablation_table(base, [metrics.time_run("random", "no-bounds", 5, lambda: mine_maximal(tx, 5, bounds=False))])
    assert table[0]["same_result"] and table[0]["node_growth"] >= 1
    t = metrics.bound_tightness(base)
    assert t is None or 0 < t <= 1
    assert metrics.pass_log_frame(spark, base.result).count() == len(base.result.log.rows)


def test_prepare(spark):
    tx = frame(spark, ["ab", "ab", "ab", "abc", "ad"])
    assert sorted(r[0] for r in prepare.drop_common_items(tx, 0.8).select("item").distinct().collect()) == ["c", "d"]
    sets = tx.groupBy("tid").agg(F.collect_set("item").alias("items"))
    assert {x for r in prepare.drop_common_items(sets, 0.8).collect() for x in r["items"]} == {"c", "d"}
    assert tuple(prepare.describe_transactions(tx).first()) == (5, 2.2, 3, 4)
    assert prepare.filter_transactions(tx, ["a", "c"]).select("tid").distinct().count() == 1
    df = spark.createDataFrame([(k, 1, k % 3, float(k)) for k in range(100)], "id int, one int, three int, x double")
    assert prepare.drop_uninformative(df, ["id", "one", "three"]) == ["three"]
    assert df.select(prepare.bin_quantile(df, "x", 4).alias("b")).distinct().count() == 4
    pairs = {(r["a"], r["b"]): r["support"] for r in prepare.pair_supports(tx, 2).collect()}
    assert pairs == {("a", "b"): 4}


FRAME_SWITCHES = [
    {}, {"order": "static"}, {"order": "initial", "bounds": False}, {"pass2": "full", "superset": "own"}, {"root_bounds": True}, {"superset": "none", "collapse": True},
    {"longest_only": True}, {"constraints": (MinLength(3),)}, {"constraints": (MustContain(["a"]),)}, {"constraints": (Exclude(["b"]),)}, {"constraints": (MustContain(["zz"]),)},
]


@pytest.mark.parametrize("options", FRAME_SWITCHES, ids=str)
def test_frames_take_every_option(spark, options):
    """The search in frames against brute force and against the search on the driver."""
    sets = random_sets(3)
    tx = frame(spark, sets)
    r, d = mine_maximal(tx, 7, state="frames", **options), mine_maximal(tx, 7, **options)
    assert got(r) == got(d) and r.longest == d.longest
    assert sorted(map(tuple, r.to_frame().collect())) == sorted(map(tuple, d.to_frame().collect()))
    if not set(options) & {"longest_only", "constraints"}:
        assert got(r) == maximal(brute(sets, 7))


@pytest.mark.parametrize("options", [{"output": "maximal", "grouped_index": True}, {"bounds": True}], ids=str)
def test_levels_in_frames(spark, options):
    """Levels in tables against the same levels on the driver: sets, supports and what each pass counts."""
    sets = random_sets(4)
    frequent, tx = brute(sets, 5), frame(spark, sets)
    f, d = mine_levelwise(tx, 5, state="frames", **options), mine_levelwise(tx, 5, **options)
    assert got(f) == got(d) == (maximal(frequent) if "output" in options else frequent)
    assert (f.passes, f.longest, f.nodes_counted, f.log.total("bounded_hits")) == (d.passes, d.longest, d.nodes_counted, d.log.total("bounded_hits"))


def test_levels_in_frames_without_sets(spark):
    assert mine_levelwise(frame(spark, []), 1, state="frames").to_frame().count() == 0
    assert got(mine_levelwise(frame(spark, [("a",), ("b",)]), 2, state="frames", output="maximal")) == {}


def test_frames_resume_and_rules(spark, tmp_path):
    from lodestrata.plans.constraints import Constraint

    tx, folder = frame(spark, random_sets(5)), f"file://{tmp_path}/run"
    whole = mine_maximal(tx, 6, state="frames", run_dir=folder, keep_counts=True)
    assert got(whole) == got(mine_maximal(tx, 6, state="frames", run_dir=folder, resume=True)) == got(mine_maximal(tx, 6, run_dir=folder, resume=True)) == got(mine_maximal(tx, 6))
    # ties are ordered by rank in frames, so the nodes may differ from those on the driver; each rule is a rule
    every = {(r["antecedent"], r["consequent"]): (r["support"], r["confidence"]) for r in rules.rules_complete(tx, whole, 0.6).collect()}
    own = [(r["antecedent"], r["consequent"], r["support"], r["confidence"]) for r in rules.rules_from_nodes(whole, 0.6).collect()]
    assert own and all(every[a, c] == (n, pytest.approx(share)) for a, c, n, share in own)
    with pytest.raises(ValueError):
        mine_maximal(tx, 6, state="frames", constraints=(Constraint(),))


def test_counters_of_very_many_tasks(spark):
    """Two levels of sums give the same counts, whatever the number of partitions."""
    data = encode(frame(spark, random_sets(6, n=200)), 5)
    nodes = [((0,), (1, 2)), ((1,), (2, 3))]
    want = count_nodes(data.blocks, nodes)
    many = data.blocks.repartition(2000)
    full, tails = count_nodes(many.unionByName(data.blocks.repartition(700)), nodes)
    assert (full == 2 * want[0]).all() and all((a == 2 * b).all() for a, b in zip(tails, want[1]))
    data.release()


def test_bounds_of_a_level_equal_single_ones():
    from lodestrata.operators.bounds import Level, level_bounds
    from lodestrata.plans.levelwise import generate

    rng = random.Random(2)
    frequent = brute(random_sets(8), 4)
    rank = {x: k for k, x in enumerate("abcdefgh")}
    known = {tuple(rank[x] for x in s): n for s, n in frequent.items()}
    lower = {s: n - rng.randrange(3) for s, n in known.items()}
    upper = {s: n + rng.randrange(3) for s, n in known.items()}
    for k in (3, 4, 5):
        one, two = [s for s in known if len(s) == k - 1], [s for s in known if len(s) == k - 2]
        candidates = generate(sorted(one))
        if candidates:
            best, most = level_bounds(candidates, Level(one, lower, upper, k - 1), Level(two, lower, upper, k - 2))
            sides = {s: v for s, v in lower.items() if len(s) in (k - 1, k - 2)}, {s: v for s, v in upper.items() if len(s) in (k - 1, k - 2)}
            assert [(a, b) for a, b in zip(best.tolist(), most.tolist())] == [bound_support(c, *sides) for c in candidates]


def test_large_groups_are_mined_apart(spark):
    rows = [(g, f"{g}{k}", x) for g, seed in (("p", 1), ("q", 2), ("r", 3)) for k, s in enumerate(random_sets(seed, n=20 if g == "q" else 8)) for x in s]
    tx = spark.createDataFrame(rows, "g string, tid string, item string")
    want = sorted(map(tuple, mine_per_group(tx, "g", 0.5).collect()))
    assert want and sorted(map(tuple, mine_per_group(tx, "g", 0.5, local_rows=50).collect())) == want


def _joins(plan):
    """Join nodes of an optimized plan."""
    children = plan.children()
    return [plan] * (plan.nodeName() == "Join") + [x for k in range(children.size()) for x in _joins(children.apply(k))]


@pytest.mark.parametrize("sent", [1 << 19, 0])
def test_join_plan_never_broadcasts_rows(spark, monkeypatch, tmp_path, sent):
    """files of rows are far smaller than the rows, and Spark judges by files."""
    from lodestrata.operators import counting
    from lodestrata.operators.counting import as_frontier, count_frontier
    from lodestrata.operators.frontier import seed_nodes

    monkeypatch.setattr(counting, "SENT_ITEMS", sent)
    rows = spark.range(100_000).select(F.sequence(F.lit(0), (F.col("id") % 4).cast("int")).alias("items"), F.lit(1).cast("bigint").alias("weight"))
    rows.write.parquet(f"{tmp_path}/rows")
    frontier = as_frontier(spark, seed_nodes([100_000, 75_000, 50_000, 25_000])[0])
    counts = count_frontier(spark.read.schema(rows.schema).parquet(f"{tmp_path}/rows"), frontier)
    plan = counts._jdf.queryExecution().executedPlan().toString()
    assert ("BroadcastHashJoin [root" in plan) == bool(sent) and ("SortMergeJoin [root" in plan) == (not sent)
    assert not any("BroadcastHashJoin [root" in line and "BuildLeft" in line for line in plan.splitlines())
    assert {tuple(r["head"]): (r["tail_supports"], r["full_support"]) for r in counts.collect()} == {(0,): ([75_000, 50_000, 25_000], 25_000), (1,): ([50_000, 25_000], 25_000), (2,): ([25_000], 25_000)}


def test_join_plan_counts_equal_rows_once(spark):
    data = encode(frame(spark, [("a", "b")] * 50 + [("b",)] * 30), 2)
    assert sorted((tuple(r["items"]), r["weight"]) for r in data.rows().collect()) == [((0, 1), 50), ((1,), 30)]


def test_traits_shuffle_no_text(spark, sf_dir):
    """of documents only traits are joined with labels, and labels aren't broadcast."""
    from lodestrata.plans.workloads import WORKLOADS

    execution = WORKLOADS["doc_traits"].frame(spark, sf_dir)._jdf.queryExecution()
    (join,) = _joins(execution.optimizedPlan())
    assert "text#" not in join.output().mkString(",") and "Broadcast" not in execution.executedPlan().toString()
