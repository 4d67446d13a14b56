"""The operator against brute force, hand examples and all of its variants."""

import math
import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from contrastry.functions.metrics import mean_shift, odds_ratio, risk_ratio, support
from contrastry.functions.removable import removable
from contrastry.operators import anti, cover, fd, itemsets
from contrastry.operators.contrast import contrast, contrast_by, contrast_periods
from contrastry.operators.join import JoinDim, contrast_join
from contrastry.plans import costmodel, rules
from contrastry.plans.plainsql import to_spark_sql
from contrastry.plans.sqlfront import contrast_sql, parse
from contrastry.spec import FD, ContrastSpec, PhysicalOptions

ON = ["a", "b", "c"]


def random_rows(n=400, seed=1):
    r = random.Random(seed)
    rows = []
    for _ in range(n):
        a, b, c = r.choice("xyz"), r.choice(["p", "q", None]), r.randrange(4)
        bad = r.random() < (0.7 if (a, c) == ("x", 1) else 0.5 if b == "p" and c == 2 else 0.15)
        rows.append((a, b, c, r.random() * 100, bad))
    return rows


@pytest.fixture(scope="module")
def frame(spark):
    return spark.createDataFrame(random_rows(), "a string, b string, c int, v double, bad boolean").cache()


def brute(rows, min_rr, min_support, order=3, minimal=True, nulls="skip"):
    gt, gc = sum(r[4] for r in rows), sum(not r[4] for r in rows)
    found = {}
    for n in range(1, order + 1):
        for cols in combinations(range(3), n):
            cells = {}
            for r in rows:
                key = tuple(r[i] for i in cols)
                if nulls == "skip" and None in key:
                    continue
                t = cells.setdefault(key, [0, 0])
                t[0 if r[4] else 1] += 1
            for key, (a, b) in cells.items():
                rest = (gt - a) + (gc - b)
                base = (gt - a) / rest if rest else None
                rr = None if base is None else (math.inf if base == 0 else (a / (a + b)) / base)
                if rr is not None and rr >= min_rr and a / gt >= min_support:
                    found[tuple(zip(cols, key))] = (a, b, round(rr, 6))
    if minimal:
        found = {k: v for k, v in found.items() if not any(set(q) < set(k) for q in found)}
    return found


def as_dict(df):
    out = {}
    for r in df.collect():
        key = tuple((i, r[c]) for i, c in enumerate(ON) if r["mask"] >> i & 1)
        assert len(key) == r["ord"] and key not in out
        out[key] = (r["test_count"], r["control_count"], round(r["risk_ratio"], 6))
    return out


CLAUSES = [risk_ratio() >= 1.4, support() >= 0.03]


@pytest.mark.parametrize("minimal", [True, False])
def test_matches_brute_force(frame, minimal):
    assert as_dict(contrast_by(frame, F.col("bad"), ON, CLAUSES, minimal=minimal)) == brute(random_rows(), 1.4, 0.03, minimal=minimal)


@pytest.mark.parametrize("order", [1, 2, 4])
def test_orders(frame, order):
    assert as_dict(contrast_by(frame, F.col("bad"), ON, CLAUSES, order, False)) == brute(random_rows(), 1.4, 0.03, min(order, 3), False)


@pytest.mark.parametrize(
    "options",
    [PhysicalOptions.plain(), PhysicalOptions(key="packed"), PhysicalOptions(key="array"), PhysicalOptions(layout="row"), PhysicalOptions(bitmap="all", collapse=False), PhysicalOptions(bitmap="all"), PhysicalOptions(bitmap="cost", bitmap_ratio=12), PhysicalOptions(local_prune=True), PhysicalOptions(local_prune=True, layout="row", driver_rows=0), PhysicalOptions(sets_per_pass=1, broadcast_items=0), PhysicalOptions(driver_rows=0)],
)
def test_options_agree(frame, options):
    assert as_dict(contrast_by(frame.repartition(5), F.col("bad"), ON, CLAUSES, options=options)) == brute(random_rows(), 1.4, 0.03)


def test_null_as_value(frame):
    found = as_dict(contrast_by(frame, F.col("bad"), ON, CLAUSES, minimal=False, null_policy="value"))
    assert found == brute(random_rows(), 1.4, 0.03, minimal=False, nulls="value")


def test_plain_sql_agrees(spark, frame):
    frame.withColumnRenamed("bad", "is_test").createOrReplaceTempView("plain")
    got = as_dict(spark.sql(to_spark_sql(ContrastSpec(tuple(ON), tuple(CLAUSES)), "SELECT * FROM plain")))
    assert got == brute(random_rows(), 1.4, 0.03)


def test_edges(spark):
    df = spark.createDataFrame([("x", True)] * 4 + [("y", False)] * 4 + [("x", None)], "k string, bad boolean")
    only = contrast_by(df, F.col("bad"), ["k"], [risk_ratio() >= 2.0, support() >= 1.0]).collect()
    assert [(r.k, r.test_count, r.control_count, r.risk_ratio) for r in only] == [("x", 4, 0, math.inf)]
    assert contrast_by(df.filter("not bad"), F.col("bad"), ["k"], [support() >= 0.1]).collect() == []
    assert contrast_by(df.limit(0), F.col("bad"), ["k"], [support() >= 0.1]).collect() == []
    empty_control = contrast_by(df.filter("bad"), F.col("bad"), ["k"], [support() >= 0.5]).collect()
    assert [(r.k, r.support) for r in empty_control] == [("x", 1.0)]
    # 0/0: no row lies outside the explanation, so its risk ratio is undefined and fails.
    assert contrast_by(df.filter("bad"), F.col("bad"), ["k"], [risk_ratio() >= 0.0, support() >= 0.5]).collect() == []


def test_two_relations_and_ranking(frame):
    test, control = frame.filter("bad"), frame.filter("not bad")
    df = contrast(test, control, ON, CLAUSES, rank_by="risk_ratio")
    assert as_dict(df) == brute(random_rows(), 1.4, 0.03)
    scores = [r.risk_ratio for r in df.collect()]
    assert scores == sorted(scores, reverse=True)
    with pytest.raises(ValueError):
        contrast(test, control.drop("a"), ON, CLAUSES)
    with pytest.raises(ValueError):
        contrast_by(frame.withColumn("m", F.create_map(F.lit(1), F.lit(2))), F.col("bad"), ["m"], CLAUSES)


def test_other_metrics(frame):
    rows = random_rows()
    gt, gc = sum(r[4] for r in rows), sum(not r[4] for r in rows)
    for r in contrast_by(frame, F.col("bad"), ["a"], [odds_ratio() >= 0.0, support() >= 0.0], 1, False).collect():
        a, b = r.test_count, r.control_count
        assert r.odds_ratio == pytest.approx(a * (gc - b) / (b * (gt - a)))
    for r in contrast_by(frame, F.col("bad"), ["a"], [mean_shift("v", "percent") >= -1000.0, support() >= 0.01], 1, False).collect():
        mean = lambda side: sum(x[3] for x in rows if x[0] == r.a and x[4] == side) / sum(1 for x in rows if x[0] == r.a and x[4] == side)  # noqa: E731, B023
        assert r.mean_shift == pytest.approx(100 * (mean(True) - mean(False)) / mean(False))


def test_removable(spark):
    df = spark.range(20).select(F.col("id").cast("double").alias("x"), (F.col("id") < 7).alias("taken"))
    for name in ("sum", "count", "avg", "var"):
        r = removable(name)
        whole, taken = (d.agg(*[s.alias(f"s{i}") for i, s in enumerate(r.state(F.col("x")))]).first() for d in (df, df.filter("taken")))
        left = spark.range(1).select(r.left([F.lit(v) for v in whole], [F.lit(v) for v in taken])).first()[0]
        want = df.filter("not taken").agg({"sum": F.sum, "count": F.count, "avg": F.avg, "var": F.var_pop}[name]("x")).first()[0]
        assert left == pytest.approx(want)
    with pytest.raises(ValueError):
        removable("max")


def test_periods(spark):
    df = spark.sql("SELECT timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(cast(id % 14 as int)) AS ts, if(id % 14 < 7, 'old', 'new') AS k FROM range(140)")
    at = lambda d: F.lit(f"2024-01-{d:02d}").cast("timestamp_ntz")
    r = contrast_periods(df, "ts", (at(8), at(15)), (at(1), at(8)), ["k"], [risk_ratio() >= 2.0, support() >= 0.5]).collect()
    assert [(x.k, x.test_count, x.control_count) for x in r] == [("new", 70, 0)]


def test_anti_and_covered(frame):
    test, control = frame.filter("bad"), frame.filter("not bad")
    found = brute(random_rows(), 1.4, 0.03)
    hit = lambda r: any(all(r[i] == v for i, v in k) for k in found)
    bad = [r for r in random_rows() if r[4]]
    assert anti.anti_contrast(test, control, ON, CLAUSES).count() == sum(not hit(r) for r in bad)
    assert anti.covered(test, contrast(test, control, ON, CLAUSES), ON).count() == sum(hit(r) for r in bad)


def test_sql_surface(spark, frame):
    frame.createOrReplaceTempView("logs")
    text = "SELECT * FROM (SELECT * FROM logs WHERE bad) t CONTRAST (SELECT * FROM logs WHERE NOT bad) c ON a, b, c COMPARE BY risk_ratio >= 1.4, support >= 0.03 MAX ORDER 3"
    assert as_dict(contrast_sql(spark, text)) == brute(random_rows(), 1.4, 0.03)
    form = "CONTRAST(TEST (SELECT * FROM logs WHERE bad), CONTROL (SELECT * FROM logs WHERE NOT bad), ON (a, b, c), COMPARE (risk_ratio >= 1.4, support >= 0.03), MAX ORDER 2, MINIMAL OFF)"
    assert as_dict(contrast_sql(spark, form, "found")) == brute(random_rows(), 1.4, 0.03, 2, False)
    assert spark.table("found").count() == len(brute(random_rows(), 1.4, 0.03, 2, False))
    assert parse(text.replace("CONTRAST", "ANTI CONTRAST"))["anti"]
    for wrong in ("SELECT * FROM (SELECT 1) ON a", text.replace("support", "unknown"), text + " MAX"):
        with pytest.raises(ValueError):
            parse(wrong)


def test_fds(spark):
    rows = [(i % 6, f"n{i % 6}", i % 6 // 2, i % 5, i % 6 == 1 or i % 7 == 0) for i in range(300)]
    df = spark.createDataFrame(rows, "id int, name string, grp int, other int, bad boolean")
    found = {(f.lefts[0], f.right) for f in fd.discover(df, ["id", "name", "grp", "other"])}
    assert found == {("id", "name"), ("name", "id"), ("id", "grp"), ("name", "grp")}
    on = ["id", "name", "grp", "other"]
    clauses = [risk_ratio() >= 1.3, support() >= 0.02]
    off = contrast_by(df, F.col("bad"), on, clauses, minimal=False)
    cut = contrast_by(df, F.col("bad"), on, clauses, minimal=False, fds=[FD(*f) for f in found])
    keep = off.filter("name is null and not (id is not null and grp is not null)")
    assert sorted(map(str, cut.collect())) == sorted(map(str, keep.collect()))
    assert {(f.lefts[0], f.right) for f in rules.closure((FD("a", "b"), FD("b", "c")))} == {("a", "b"), ("b", "c"), ("a", "c")}


def shared_key(spark):
    rows = [(k, side) for k in ("x", "y") for side in [True] * 50 + [False] * 50] + [("z", True)] * 100 + [("z", False)] * 900
    facts = spark.createDataFrame(rows, "k string, bad boolean")
    return facts, spark.createDataFrame([("x", "v"), ("y", "v"), ("z", "w")], "key string, attr string")


def test_pushdown_loses_a_shared_value_and_the_sound_one_does_not(spark):
    facts, dim = shared_key(spark)
    run = lambda s: {r.attr: round(r.risk_ratio, 3) for r in contrast_join(facts, F.col("bad"), [JoinDim(dim, "k", "key")], ["attr"], [risk_ratio() >= 4.0, support() >= 0.01], s).collect()}
    assert run("join_first") == run("aggregate_first") == run("sound_pushdown") == run("adaptive") == {"v": 5.0}
    assert run("key_pushdown") == {}
    with pytest.raises(ValueError):
        contrast_join(facts, F.col("bad"), [JoinDim(dim.unionAll(dim), "k", "key")], ["attr"], CLAUSES)


def test_cover_is_complete_and_near_the_best(spark):
    sets = {1: ({1, 2, 3}, 3.0), 2: ({3, 4}, 1.0), 3: ({4, 5, 6}, 2.0), 4: ({1, 2}, 1.5), 5: ({5, 6}, 1.2), 6: ({7}, 9.0)}
    members = spark.createDataFrame([(k, e, 1) for k, (s, _) in sets.items() for e in s], "set_id long, element long, weight long")
    costs = spark.createDataFrame([(k, c) for k, (_, c) in sets.items()], "set_id long, cost double")
    chosen = [r.set_id for r in cover.weighted_set_cover(members, costs).collect()]
    assert set().union(*[sets[k][0] for k in chosen]) == set(range(1, 8))
    best = min(sum(sets[k][1] for k in ks) for n in range(1, 7) for ks in combinations(sets, n) if set().union(*[sets[k][0] for k in ks]) == set(range(1, 8)))
    assert sum(sets[k][1] for k in chosen) <= best * sum(1 / i for i in range(1, 4)) + 1e-9


def test_cover_rounds_agree_wherever_they_run(spark):
    r = random.Random(4)
    rows = [(s, e, 1 + e % 3) for s in range(25) for e in range(40) if r.random() < 0.15]
    members = spark.createDataFrame(rows, "set_id long, element long, weight long")
    costs = spark.createDataFrame([(s, float(r.randrange(1, 6))) for s in range(25)], "set_id long, cost double")
    run = lambda most: sorted(tuple(x) for x in cover.weighted_set_cover(members, costs, most).collect())
    here = run(10_000)
    assert run(0) == here
    # One set after the other, by hand.
    cost = {x.set_id: x.cost for x in costs.collect()}
    left, want = set(e for _, e, _ in rows), set()
    weight = {e: w for _, e, w in rows}
    while left:
        gain = {s: sum(weight[e] for t, e, _ in rows if t == s and e in left) for s in range(25)}
        s = min((cost[s] / g, s) for s, g in gain.items() if g)[1]
        want.add((s, gain[s]))
        left -= {e for t, e, _ in rows if t == s}
    assert {(s, g) for s, _, g in here} == want


def test_pushdown_below_a_ratio_of_one(spark):
    r = random.Random(9)
    facts = spark.createDataFrame([(r.randrange(30), r.choice("pq"), r.random() < 0.5) for _ in range(600)], "k int, f string, bad boolean")
    dim = spark.createDataFrame([(k, k % 7, f"g{k % 4}") for k in range(30)], "key int, a int, g string")
    run = lambda way, ratio: sorted(str(x) for x in contrast_join(facts, F.col("bad"), [JoinDim(dim, "k", "key")], ["a", "g", "f"], [risk_ratio() >= ratio, support() >= 0.01], way, minimal=False, options=PhysicalOptions(broadcast_items=5), key_limit=10_000, v_fraction_limit=2.0).collect())
    for ratio in (0.3, 1.0, 1.3):
        want = run("join_first", ratio)
        assert want and run("sound_pushdown", ratio) == run("adaptive", ratio) == run("aggregate_first", ratio) == want
    with pytest.raises(ValueError):
        contrast_join(facts.drop("k"), F.col("bad"), [JoinDim(dim, "k", "key")], ["a"], CLAUSES)


def test_the_bound_on_a_cell_holds():
    from contrastry.operators.join import share_bound

    r = random.Random(2)
    for _ in range(2000):
        gt, gc = r.randrange(1, 200), r.randrange(1, 200)
        a, b = r.randrange(0, gt), r.randrange(0, gc)
        if a + b and gt - a:
            ratio = (a / (a + b)) / ((gt - a) / (gt - a + gc - b))
            if ratio >= 1:
                assert a / (a + b) >= share_bound(ratio, gt / (gt + gc), (a + b) / (gt + gc)) - 1e-12


def test_local_counts_exchange_nothing_and_segments_prune_soundly(spark):
    from contrastry.operators import localprune

    r = random.Random(6)
    spec = ContrastSpec(("a", "b"), (support() >= 0.02,), 2, False, options=PhysicalOptions(local_prune=True))
    pair = lambda: (1, 40) if r.random() < 0.2 else (r.randrange(1, 30), r.randrange(40, 70))
    rows = [(*pair(), int(r.random() < 0.5)) for _ in range(3000)]
    encoded = spark.createDataFrame([(a, b, t, 1 - t) for a, b, t in rows], "k0 int, k1 int, t0 long, c0 long").repartition(5)
    local = localprune.local_counts(encoded.cache(), [(0, 1)], [0, 1], 2, spec, most=50)
    plan = local._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan.split("InMemoryTableScan")[0]
    counts = {}
    for a, b, t in rows:
        x = counts.setdefault((a, b), [0, 0])
        x[1 - t] += 1
    need = 0.02 * sum(t for *_, t in rows)
    got = {(x.i0, x.i1): [x.t0, x.c0] for x in localprune.merged(encoded, [(0, 1)], [0, 1], 2, spec, None).collect()}
    assert all(counts[k] == v for k, v in got.items()) and {k for k, v in counts.items() if v[0] >= need} <= set(got)
    share = localprune.pruned_share(local, 2, spec).first()
    assert 0 < share.merged <= share.entries


def test_explain_and_antimonotone(spark, frame):
    from contrastry.functions.metrics import influence, intervention
    from contrastry.operators.explain import check_antimonotone, explain_influence, explain_intervention

    top = explain_influence(frame, F.col("bad"), ["a", "c"], "v", "avg", 0.5, "delta", 0.01, 2, top=5).collect()
    scores = [x.influence for x in top]
    assert len(top) == 5 and scores == sorted(scores, reverse=True)
    rows = random_rows()
    mean = lambda xs: sum(xs) / len(xs)
    for x in top:
        hit = lambda r: all(r[i] == v for i, v in ((0, x.a), (2, x.c)) if v is not None)  # noqa: B023, E731
        effect = lambda side: mean([r[3] for r in rows if r[4] == side]) - mean([r[3] for r in rows if r[4] == side and not hit(r)])  # noqa: B023, E731
        n = lambda side: sum(r[4] == side and hit(r) for r in rows)  # noqa: B023, E731
        assert x.influence == pytest.approx(0.5 * effect(True) / n(True) - 0.5 * effect(False) / n(False))
    two = explain_intervention(frame.filter("bad"), frame.filter("not bad"), ["a"], "v", "sum", "v", "count", max_order=1).collect()
    for x in two:
        assert x.intervention == pytest.approx(sum(r[3] for r in rows if r[4] and r[0] != x.a) / sum(not r[4] and r[0] != x.a for r in rows))
    assert check_antimonotone(support(), 0.05, frame, F.col("bad"), ["a", "c"]).isEmpty()
    assert not check_antimonotone(risk_ratio(), 1.4, frame, F.col("bad"), ["a", "c"]).isEmpty()
    assert influence("v", agg="var").aggs != intervention("v", "avg").aggs


def test_one_scan_for_two_filters(spark, frame):
    from contrastry.operators.contrast import contrast_filters
    from contrastry.plans.sqlfront import one_source

    both = frame.filter("c >= 2").select(*ON, F.lit(True).alias("t")).unionByName(frame.filter("a = 'x'").select(*ON, F.lit(False).alias("t")))
    want = as_dict(contrast_by(both, F.col("t"), ["a", "b", "c"], CLAUSES, minimal=False))
    assert as_dict(contrast_filters(frame, F.col("c") >= 2, F.col("a") == "x", ON, CLAUSES, minimal=False)) == want
    assert one_source("SELECT * FROM t WHERE a", "select * from t where b") is None  # other letters: taken as two
    assert one_source("SELECT * FROM t WHERE a > 1", "SELECT * FROM t WHERE b") == ("SELECT * FROM t", "a > 1", "b")
    for other in ("SELECT * FROM u WHERE b", "SELECT * FROM t", "SELECT a, count(*) FROM t WHERE b GROUP BY a", "SELECT * FROM t WHERE a IN (SELECT b FROM c WHERE d)"):
        assert one_source("SELECT * FROM t WHERE a", other) is None


def test_wide_tables(spark):
    """Many columns: dependencies and combinations are found without a column of the plan for each."""
    r = random.Random(3)
    wide = spark.createDataFrame([tuple([k % 5, k % 5 + 10] + [r.randrange(4) for _ in range(28)]) for k in range(120)], [f"c{i}" for i in range(30)])
    found = {(f.lefts[0], f.right) for f in fd.discover(wide, wide.columns, at_once=50)}
    assert found == {("c0", "c1"), ("c1", "c0")}
    counts = {x.columns: (x.occurring, x.possible) for x in costmodel.combo_count(wide, wide.columns, 2).collect()}
    assert len(counts) == 435 and counts["c0,c1"] == (5, 25) and counts["c2,c3"][0] == wide.select("c2", "c3").distinct().count()


def test_itemsets(frame):
    from contrastry.baselines import engines

    found = itemsets.frequent_itemsets(frame, ["a", "c"], 0.05, 2)
    want = sorted((tuple(r.items), r.freq) for r in engines.fpgrowth(frame, ["a", "c"], 0.05, 2).collect())
    assert sorted((tuple(r.items), r.freq) for r in engines.as_item_arrays(found, ["a", "c"]).collect()) == want
    assert sorted((tuple(r.items), r.freq) for r in engines.apriori(frame, ["a", "c"], 0.05, 2).collect()) == want
    sets = [frozenset(k) for k, _ in want]
    maximal = engines.as_item_arrays(itemsets.maximal_itemsets(frame, ["a", "c"], 0.05, 2), ["a", "c"]).collect()
    assert {frozenset(r.items) for r in maximal} == {s for s in sets if not any(s < t for t in sets)}


def test_cost_model(spark):
    assert costmodel.choose(10, 100) and not costmodel.choose(1000, 100)
    assert costmodel.and_count([2, 3, 4], 2) == 6 + 8 + 12
    assert {r.columns: (r.occurring, r.possible) for r in costmodel.combo_count(spark.createDataFrame([(1, 1, 1), (1, 2, 1), (2, 2, 1)], "x int, y int, z int"), ["x", "y", "z"]).collect()} == {"x,y,z": (3, 4)}


def test_entry_points(spark):
    import __spark_entry__ as e

    names = e.queries()
    assert set(e.oracle_sql()) <= set(names)
    assert e.entry(spark).count() >= 0


def test_leaks_anywhere_in_an_item(spark):
    from contrastry.workloads import leaked

    item = " ".join(f"Word{i}" for i in range(30))
    items = spark.createDataFrame([(item,), ("tiny one",), ("",), (None,)], "text string")
    w = item.split()
    texts = {1: item, 2: "x " + " ".join(w[11:19]) + " y", 3: "x\n" + "  ".join(w[-8:]).upper(), 4: " ".join(w[:7]), 5: "a TINY  one b", 6: "tiny", 7: "", 8: None, 9: " ".join(w[11:18]) + " gap " + w[18]}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    assert {r.doc_id for r in leaked(docs, items).collect()} == {1, 2, 3, 5}
    many = spark.range(6000).selectExpr("concat_ws(' ', transform(sequence(1, 9), k -> concat('m', id, '_', k))) AS text")
    assert leaked(spark.createDataFrame([(1, "z " + " ".join(f"m5999_{k}" for k in range(2, 10)))], "doc_id long, text string"), many).count() == 1
