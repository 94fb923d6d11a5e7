"""Hand-sized example, golden numbers, laws and plans of the join methods."""

import random

import pytest
from pyspark.sql import functions as F

from outerskew.model import JoinSpec, Placement
from outerskew.movement import ledger, predict, summary
from outerskew.operators.joins import METHODS, split_counted_join
from outerskew.plans import chooser
from outerskew.plans.placement import normal_r, normal_s
from outerskew.plans.skew import heavy_keys_exact, heavy_keys_summary
from outerskew.workload import W_SPEC, orders_r, w_placement, zipf_lines

SF = "/root/testdata/sf0.01"
SPEC = JoinSpec(("a",), ("b",), ("a", "x"), ("y",))
ANSWER = sorted([(1, "a", "p"), (1, "a", "q"), (1, "a", "s"), (2, "b", "r"), (4, "d", "u"), (4, "d", "w"), (3, "c", None)], key=str)


@pytest.fixture(scope="module")
def hand(spark):
    r = spark.createDataFrame([(1, "a"), (2, "b"), (3, "c"), (4, "d")], "a long, x string")
    s = spark.createDataFrame([(1, "p", 0), (1, "q", 0), (2, "r", 0), (1, "s", 1), (4, "u", 1), (4, "w", 1)], "b long, y string, at int")
    return r, s


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.mark.parametrize("name", METHODS)
def test_hand_sized_example(hand, name):
    options = {"t": 1} if "split" in name else {}
    assert rows(METHODS[name](*hand, SPEC, Placement(2, "at"), **options).rows) == ANSWER


def test_hand_sized_probes_and_units(hand, spark):
    run = split_counted_join(*hand, SPEC, Placement(2, "at"), t=1)
    assert rows(run.counters.select("k0", "probes")) == [(1, 2), (2, 1), (3, 0), (4, 1)]
    r, s = normal_r(hand[0], SPEC, Placement(2, "at")), normal_s(hand[1], SPEC, Placement(2, "at"))
    total = {m: ledger(m, r, s, ["k0"], 2, t=1).agg(F.sum("half_units")).head()[0] / 2 for m in METHODS}
    assert (total["split_counted"], total["redistribute"], total["counted_query"], total["key_semijoin"]) == (8, 10, 8, 10)


@pytest.mark.parametrize("delivery", ["addressed", "ordered", "broadcast"])
@pytest.mark.parametrize("counter", ["explicit", "fused"])
def test_deliveries_and_counters(hand, delivery, counter):
    assert rows(split_counted_join(*hand, SPEC, Placement(2, "at"), t=1, delivery=delivery, counter=counter).rows) == ANSWER


def test_any_heavy_set_gives_the_same_rows(hand, spark):
    rng = random.Random(5)
    for _ in range(3):
        hot = spark.createDataFrame([(n, k) for n in (0, 1) for k in (1, 2, 4) if rng.random() < 0.5] or [(0, 1)], "node int, k0 long")
        assert rows(split_counted_join(*hand, SPEC, Placement(2, "at"), hot=hot).rows) == ANSWER


def test_null_keys_null_payloads_and_empty_sides(spark):
    r = spark.createDataFrame([(1, None), (None, "n"), (2, "b"), (2, "b")], "a long, x string")
    s = spark.createDataFrame([(1, "p", 0), (None, "q", 1), (2, "r", 1), (7, "z", 0)], "b long, y string, at int")
    full = JoinSpec(("a",), ("b",), ("a", "x"), ("y",), how="full_outer")
    expected = sorted([(1, None, "p"), (None, "n", None), (2, "b", "r"), (2, "b", "r"), (None, None, "q"), (None, None, "z")], key=str)
    for name, method in METHODS.items():
        assert rows(method(r, s, full, Placement(2, "at")).rows) == expected, name
        assert rows(method(r.limit(0), s, full, Placement(2, "at")).rows) == sorted([(None, None, c) for c in "pqrz"], key=str), name
        assert rows(method(r, s.limit(0), SPEC, Placement(2, "at")).rows) == sorted([(1, None, None), (None, "n", None), (2, "b", None), (2, "b", None)], key=str), name


def test_spec_is_checked(hand):
    with pytest.raises(ValueError):
        METHODS["redistribute"](*hand, JoinSpec(("a",), ("b",), ("a", "x"), ("x",)), Placement(2, "at"))
    with pytest.raises(ValueError):
        METHODS["redistribute"](*hand, JoinSpec(("x",), ("b",), ("a", "x"), ("y",)), Placement(2, "at"))


@pytest.fixture(scope="module")
def placed(spark):
    s = zipf_lines(spark, SF, "100")
    spec = JoinSpec(W_SPEC.left_keys, W_SPEC.right_keys, W_SPEC.left_cols, ("qty", "ident"))
    return normal_r(orders_r(spark, SF), spec, w_placement(16)).cache(), normal_s(s, spec, w_placement(16)).cache()


# Max and mean units of the methods at sf0.01, 16 nodes, skew 1.
GOLDEN = {"redistribute": (9702, 4688), "duplicate": (24702, 19688), "key_semijoin": (3298, 3220), "counted_query": (2498, 2459)}
GOLDEN_T = {0: (2498, 2459, 13420, 13257), 1: (2532, 2459, 4382, 4278), 4: (2925, 2858, 3084, 3017), 16: (3475, 3339, 3490, 3353), 256: (6530, 4319, 6530, 4319), 10**6: (9702, 4688, 9702, 4688)}


def test_received_units_are_the_golden_ones(placed):
    r, s = placed
    for m, (most, mean) in GOLDEN.items():
        x = summary(ledger(m, r, s, ["k0"], 16), 16).head()
        assert (round(x["max_units"]), round(x["avg_units"])) == (most, mean), m
    for t, expected in GOLDEN_T.items():
        found = []
        for m in ("split_counted", "split_duplicate_rowid"):
            x = summary(ledger(m, r, s, ["k0"], 16, t=t), 16).head()
            found += [round(x["max_units"]), round(x["avg_units"])]
        assert tuple(found) == expected, t


def test_laws(placed):
    r, s = placed
    total = lambda m, **o: ledger(m, r, s, ["k0"], 16, **o).agg(F.sum("half_units")).head()[0]
    assert total("split_counted", t=0) == total("counted_query")
    assert total("split_counted", t=10**6) == total("redistribute")
    moved = [total("split_counted", t=t) for t in (0, 1, 2, 4, 16, 64)]
    assert moved == sorted(moved)
    assert total("split_duplicate", t=4) >= total("redistribute")
    heavy = heavy_keys_exact(s, ["k0"], 4).select("k0").distinct().count()
    assert total("split_duplicate_rowid", t=4) - total("split_counted", t=4) >= -2 * heavy


def test_summary_finds_what_exact_counting_finds(placed):
    _, s = placed
    exact = rows(heavy_keys_exact(s, ["k0"], 16).select("node", "k0", "n"))
    assert rows(heavy_keys_summary(s, "k0", 16, capacity=2048).select("node", "k0", "n")) == exact


def test_paper_scale_prediction():
    size = (1 << 26, 1 << 30, 192)
    assert predict("redistribute", *size, 1.0)[1] / 1e6 == pytest.approx(5.94, abs=0.01)
    assert predict("redistribute", *size, 1.25)[0] / 1e6 == pytest.approx(239.8, rel=0.03)
    assert predict("counted_query", *size, 1.0)[1] / 1e6 == pytest.approx(2.1, rel=0.05)
    assert predict("key_semijoin", *size, 1.0)[1] / 1e6 == pytest.approx(3.0, rel=0.05)
    assert predict("split_counted", *size, 1.0, 4)[1] / 1e6 == pytest.approx(2.3, rel=0.12)


def test_heavy_rows_do_not_move_and_no_python_runs(spark):
    plan = split_counted_join(orders_r(spark, SF), zipf_lines(spark, SF, "125"), W_SPEC, w_placement(16), t=16).rows._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Pandas" not in plan
    assert plan.count("BroadcastHashJoin") >= 3


def exchanged(df) -> list[list[str]]:
    """Names of the columns that go through each exchange of a plan."""
    text = df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    parts = [p for p in text.split("\n\n") if "Exchange" in p.split("\n")[0]]
    return [[c.split("#")[0].strip(" []") for c in line.split(":", 1)[1].split(",")] for p in parts for line in p.split("\n") if line.startswith("Input")]


@pytest.mark.parametrize("name", ["key_semijoin", "counted_query"])
def test_rows_of_s_never_move(spark, name):
    """Only keys of S and rows of R are exchanged or broadcast, at scan size and without automatic broadcasts."""
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        run = METHODS[name](orders_r(spark, SF), zipf_lines(spark, SF, "100"), W_SPEC, w_placement(16))
        moved = exchanged(run.rows)
        assert moved and not any("s" in names for names in moved), moved
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


@pytest.mark.parametrize("name", ["key_semijoin", "counted_query", "split_counted"])
def test_addressed_replies_leave_a_placed_table(spark, name):
    """S stored in buckets by node: replies go to the nodes, heavy rows of S are joined where they are."""
    from outerskew.plans.placement import node_sql
    from outerskew.sources.tables import write_placed

    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    spark.conf.set("spark.sql.sources.v2.bucketing.enabled", "true")
    try:
        lines = zipf_lines(spark, SF, "125").selectExpr("*", f"{node_sql('ident', 8)} as node")
        s = write_placed(lines, 8, f"placed_{name}", ["key"])
        options = {"t": 16} if name == "split_counted" else {}
        run = METHODS[name](orders_r(spark, SF), s, W_SPEC, Placement(8, "node"), delivery="addressed", **options)
        whole = [names for names in exchanged(run.rows) if "s" in names]
        assert len(whole) == (1 if options else 0), whole  # the light rows of the split method go home
        assert run.rows.filter("qty is not null").count() == 60_000
    finally:
        for c in ("autoBroadcastJoinThreshold", "sources.v2.bucketing.enabled", "requireAllClusterKeysForCoPartition"):
            spark.conf.unset(f"spark.sql.{c}")


def test_ledger_counts_what_a_run_moves(placed):
    """Rows of the split method's own pieces against its ledger, and broadcast replies against n times the asked keys."""
    r, s = placed
    heavy = heavy_keys_exact(s, ["k0"], 4)
    asks, light = heavy.count(), s.join(heavy, ["node", "k0"], "left_anti").count()
    by = {x["step"]: x["h"] for x in ledger("split_counted", r, s, ["k0"], 16, t=4).groupBy("step").agg(F.sum("half_units").alias("h")).collect()}
    assert by == {"distribute": 2 * r.count(), "push_light": 2 * light, "push_keys": asks, "return": asks}
    sent = ledger("split_counted", r, s, ["k0"], 16, t=4, delivery="broadcast").filter("step = 'return'").agg(F.sum("half_units")).head()[0]
    assert sent == 16 * heavy.select("k0").distinct().count()


def test_phases_and_scopes(spark):
    from outerskew.operators.joins import split_counted_phases

    took = split_counted_phases(orders_r(spark, SF), zipf_lines(spark, SF, "100"), W_SPEC, w_placement(8), t=4)
    assert list(took) == ["distribute", "push", "return", "lookup"] and all(v > 0 for v in took.values())
    a, b = (METHODS["split_duplicate_rowid"](orders_r(spark, SF), zipf_lines(spark, SF, "100"), W_SPEC, w_placement(16), t=4, scope=x).movement.agg(F.sum("half_units")).head()[0] for x in ("local", "global"))
    assert a != b


# Published max and mean units, in millions, at 192 nodes, by method and skew.
PUBLISHED = {
    "redistribute": ((5.9, 5.9), (62.4, 5.9), (239.8, 5.9)), "split_duplicate": ((5.9, 5.9), (62.4, 5.9), (239.8, 6.0)),
    "key_semijoin": ((8.7, 8.7), (3.0, 3.0), (0.7, 0.7)), "counted_query": ((5.9, 5.9), (2.1, 2.1), (0.6, 0.6)),
    "split_duplicate_rowid": ((5.9, 5.9), (3.5, 3.5), (1.3, 1.3)), "split_counted": ((5.9, 5.9), (2.3, 2.3), (0.8, 0.8)),
}


def test_published_units_by_closed_form():
    for name, cells in PUBLISHED.items():
        for skew, (most, mean) in zip((0.0, 1.0, 1.25), cells):
            t = {"split_duplicate_rowid": 64}.get(name, 4)
            found = predict(name, 1 << 26, 1 << 30, 192, skew, t)
            # one digit is published of the smallest cells; the best t at skew 1.25 is not
            slack = 0.15 if mean < 2 else 0.12
            if (name, skew) == ("split_duplicate_rowid", 1.25):
                slack = 0.3
            assert found[0] / 1e6 == pytest.approx(most, rel=slack) and found[1] / 1e6 == pytest.approx(mean, rel=slack), (name, skew, found)


def test_threshold_and_chooser(spark):
    r, s = orders_r(spark, SF), zipf_lines(spark, SF, "100")
    assert chooser.tune_threshold(r, s, W_SPEC, w_placement(16), (0, 1, 4, 64), "avg_units") == 1
    assert chooser.choose(10**9, 0, 0, 64) == ("redistribute", "")
    assert chooser.choose(10**9, 500, 100, 64) == ("split_counted", "broadcast")
    assert chooser.choose(10**9, 5 * 10**8, 10**8, 64) == ("split_counted", "addressed")
    assert chooser.choose(1000, 5, 5, 64) == ("duplicate_rowid", "")
    assert chooser.choose(10**9, 5, 5, 64, two_sided=True) == ("redistribute", "")
    run = chooser.outer_join(r, s, W_SPEC, w_placement(16))
    assert chooser.match_count(run, "qty") == 60_000 and chooser.unmatched_count(run, "qty") == 5_901


def test_summary_keeps_heavy_keys_beyond_its_capacity(spark):
    """More heavy keys than counters, and a node where nothing is dropped; all as by exact counts."""
    from pyspark.sql import functions as F

    from outerskew.plans.skew import heavy_keys_exact, heavy_keys_summary

    s = spark.range(0, 9000, 1, 3).select(F.lit(0).alias("node"), (F.col("id") % 300).alias("k"))
    s = s.unionByName(spark.range(0, 400, 1, 2).select(F.lit(1).alias("node"), (F.col("id") % 10).alias("k")))
    want = sorted(map(tuple, heavy_keys_exact(s, ["k"], 16).select("node", "k", "n").collect()))
    assert len(want) == 310 and sorted(map(tuple, heavy_keys_summary(s, "k", 16, capacity=32).select("node", "k", "n").collect())) == want
