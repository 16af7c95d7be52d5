import pytest
from pyspark.sql import functions as F

from bandsample.functions import cuts, keys
from bandsample.operators import audit, band, baselines, derive, estimate, online, select, sizes, strata
from bandsample.plans import sqlface
from bandsample.sources import io
from bandsample.streaming import stream


@pytest.fixture(scope="module")
def orders(spark, sf):
    return io.table(spark, sf, "orders")


IDS = ["o_orderkey"]


@pytest.mark.parametrize("mode", ["counted", "plan", "staged"])
@pytest.mark.parametrize("k", [0, 1, 5, 150, 1499, 1500])
def test_band_equals_full_sort(orders, mode, k):
    assert audit.same_rows(band.sample(orders, k=k, ids=IDS, mode=mode), baselines.full_sort(orders, k, IDS))


@pytest.mark.parametrize("mode", ["counted", "staged"])
def test_failed_cuts_are_repaired(orders, mode):
    seen = set()
    for seed in range(8):
        keyed = keys.portable(orders, IDS, seed)
        low, high = cuts.lo(300, 1500, 0.9999999), cuts.hi(300, 1500, 0.9999999)
        c = band.count_gates(keyed, low, high, 1500)
        seen.add("over" if c.accepted > 300 else "short" if c.accepted + c.held < 300 else "fine")
        assert audit.same_rows(band.sample(orders, k=300, ids=IDS, seed=seed, risk=0.9999999, mode=mode), baselines.full_sort(orders, 300, IDS, seed=seed))
    assert {"over", "short"} <= seen


def test_errors_and_targets(spark, orders):
    with pytest.raises(ValueError):
        band.sample(orders, k=1501, ids=IDS)
    assert band.sample(orders, k=5000, ids=IDS, cap=True).count() == 1500
    with pytest.raises(ValueError):
        band.sample(orders, k=3)
    with pytest.raises(ValueError):
        band.sample(orders.withColumn("u", F.lit(1)), k=3, ids=IDS, keep=("u",))
    assert sizes.target(100, p="0.07", mode="ceil") == 7
    assert band.sample(orders.limit(0), p="0.5", ids=IDS).count() == 0
    with pytest.raises(ValueError):
        keys.assert_unique_id(spark.createDataFrame([(1,), (1,)], "a int"), ["a"])


def test_plan_is_one_scan_with_a_filter(orders):
    plan = sqlface.plan_text(band.sample(orders, p="0.1", ids=IDS))
    assert plan.count("FileScan") == 1 and not any(x in plan for x in ("Exchange", "TakeOrdered", "Union", "Sort"))


def test_no_column_name_hides_a_step_s_own(spark, orders):
    names = ["u", "tie", "gate", "seen", "accepted", "k_i", "n", "l", "w", "z", "y", "lo", "hi", "seen_here", "rows", "_0", "_1", "rank"]
    plain = orders.select("o_orderkey", "o_orderpriority")
    df = plain.select("*", *[F.concat(F.lit(f"{c}-"), F.col("o_orderkey")).alias(c) for c in names])
    mine = lambda got: got.select("o_orderkey", "o_orderpriority")
    for mode in ("counted", "plan", "staged"):
        got = band.sample(df, k=150, ids=IDS, mode=mode)
        assert got.columns == df.columns and audit.same_rows(mine(got), band.sample(plain, k=150, ids=IDS))
        assert got.filter(" or ".join(f"`{c}` <> concat('{c}-', o_orderkey)" for c in names)).count() == 0
    for make in (lambda d: online.by_rate(d, "0.1", IDS).sample, lambda d: online.by_size(d, 90, IDS).sample, lambda d: strata.sample(d, ["o_orderpriority"], p="0.1", ids=IDS).sample, lambda d: strata.by_rate(d, ["o_orderpriority"], "0.1", IDS).sample, lambda d: strata.by_size(d, ["o_orderpriority"], 90, ids=IDS).sample, lambda d: derive.grow(d, 10, 40, IDS)):
        got = make(df)
        assert got.columns == df.columns and audit.same_rows(mine(got), make(plain))
    run = strata.sample(df.withColumn("n", F.col("o_orderpriority")), ["n"], p="0.1", ids=IDS)
    assert run.sample.count() == strata.sample(plain, ["o_orderpriority"], p="0.1", ids=IDS).sample.count()
    assert band.sample_skip(df, 100).columns == df.columns


def test_rows_that_share_a_key_are_cut_to_size(spark):
    df = spark.createDataFrame([(i // 40, i) for i in range(4000)], "id long, x long")
    for mode in ("counted", "plan", "staged"):
        for k in (1, 39, 41, 1000, 1777):
            assert band.sample(df, k=k, ids=["id"], mode=mode).distinct().count() == k
    keyed = keys.portable(df, ["id"])
    assert select.k_smallest(keyed, 999, heap=0, edge=10).count() == 999


def test_large_bands_go_by_histogram(orders, monkeypatch):
    monkeypatch.setattr(band, "HELD", 5)
    assert audit.same_rows(band.sample(orders, k=400, ids=IDS), baselines.full_sort(orders, 400, IDS))


def test_layout_does_not_matter(orders):
    a = band.sample(orders, k=200, ids=IDS)
    b = band.sample(orders.repartition(7, "o_custkey"), k=200, ids=IDS)
    assert audit.same_rows(a, b)


def test_fast_and_file_keys(spark, sf, orders):
    assert band.sample(orders, k=123, ids=IDS, keyer="fast").distinct().count() == 123
    assert band.sample(orders, k=123, keyer="file").distinct().count() == 123
    assert band.sample_skip(orders, 200).distinct().count() == 200


@pytest.mark.parametrize("counter", ["global", "local", "lagged"])
def test_online_equals_full_sort(orders, counter):
    df = io.write_once(orders.repartition(6), "test")
    run = online.by_rate(df, "0.2", IDS, counter, wave=2)
    assert run.n == 1500 and run.k == 300 and audit.same_rows(run.sample, baselines.full_sort(orders, 300, IDS))
    tight = online.by_rate(df, "0.2", IDS, counter, tighten=True)
    assert tight.held <= run.held and audit.same_rows(tight.sample, run.sample)
    run = online.by_size(df, 100, IDS, counter, wave=2)
    assert audit.same_rows(run.sample, baselines.full_sort(orders, 100, IDS))
    assert online.by_size(df, 9999, IDS, counter).sample.count() == 1500


def rows_read(spark, make):
    """Rows that the scans of all jobs of `make` gave out."""
    store = spark.sparkContext._jsc.sc().statusStore()
    ids = lambda: {s.stageId(): s.inputRecords() for s in list_of(store)}

    def list_of(store):
        jvm = spark.sparkContext._jvm
        empty = jvm.java.util.ArrayList()
        found = store.stageList(empty, False, False, spark.sparkContext._gateway.new_array(jvm.double, 0), empty)
        return [found.apply(i) for i in range(found.size())]

    before = ids()
    make()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    return sum(n for i, n in ids().items() if i not in before)


def test_lagged_counters_need_no_scan_before(spark, orders):
    df = io.write_once(orders.repartition(6), "test")
    waves = online.file_waves(df, 2)
    assert len(waves) == 3 and sum(w.count() for w in waves) == 1500
    made = []
    survivors = lambda: made.append(online._pass(df, IDS, 1, "portable", "lagged", 2, lambda rows: rows.filter("seen >= 0"), "test"))
    read = rows_read(spark, survivors)
    assert made[0][1] == 1500 and made[0][0].count() == 1500
    assert read <= 1500 + 1500  # one scan, and the files' names, which read no column
    held = {c: online.by_size(df, 60, IDS, c, wave=2).held for c in ("global", "lagged", "local")}
    assert held["global"] <= held["lagged"] <= held["local"]
    gate = lambda rows, sealed: rows.withColumn("accepted", F.lit(True))
    all_rows, known, sealed = strata._pass(df, ["o_orderpriority"], IDS, 1, "portable", "lagged", 2, gate, "test")
    assert all_rows.count() == 1500 and known.agg(F.sum("n")).first()[0] == 1500
    seen = strata.with_counts(orders.coalesce(1), ["o_orderpriority", "o_orderstatus"], {("1-URGENT", "F"): 5}).filter("o_orderpriority = '1-URGENT' and o_orderstatus = 'F'")
    assert sorted(r.seen_here for r in seen.collect()) == list(range(6, seen.count() + 6))


def test_online_repair(orders):
    for seed in range(4):
        run = online.by_rate(orders, "0.2", IDS, "global", risk=0.9999999, seed=seed)
        assert audit.same_rows(run.sample, baselines.full_sort(orders, 300, IDS, seed=seed))


def test_more_tasks_hold_more(orders):
    held = [online.by_rate(orders.repartition(m), "0.1", IDS).held for m in (1, 4, 16)]
    assert held == sorted(held) and held[0] < held[-1]


def test_strata_sizes_nulls_and_ties(spark):
    rows = [(i, None if i % 7 == 0 else "a" if i % 5 else "b") for i in range(400)] + [(1000, "one")]
    df = spark.createDataFrame(rows, "id int, g string")
    run = strata.sample(df, ["g"], p="0.25", ids=["id"])
    want = {r["g"]: int(r["n"] * 0.25 + 0.5) for r in df.groupBy("g").agg(F.count("*").alias("n")).collect()}
    got = {r["g"]: r["n"] for r in run.sample.groupBy("g").agg(F.count("*").alias("n")).collect()}
    assert {k: v for k, v in want.items() if v} == got
    for other in (strata.by_rate(df.repartition(3), ["g"], "0.25", ["id"]), strata.by_rate(df, ["g"], "0.25", ["id"], tighten=True), strata.sample(df, ["g"], p="0.25", ids=["id"], risk=0.9999999)):
        assert audit.same_rows(other.sample, run.sample)
    by_size = strata.by_size(df.repartition(3), ["g"], 40, ids=["id"])
    assert by_size.sample.count() == 40
    assert strata.sample(df.limit(0), ["g"], p="0.5", ids=["id"]).sample.count() == 0


def test_allocation_adds_up(spark):
    t = spark.createDataFrame([("a", 7), ("b", 7), ("c", 7), (None, 1)], "g string, n long")
    for k in range(23):
        assert sizes.allocate(t, ["g"], k=k).agg(F.sum("k_i")).first()[0] == k


def test_reservoir_forms_agree(orders):
    assert audit.same_rows(baselines.reservoir(orders, 50, IDS, IDS), baselines.reservoir_one_task(orders, 50, IDS, IDS))
    assert baselines.reservoir_one_task(orders, 2000, IDS, IDS).count() == 1500


def test_sequential_sizes(orders):
    for k in (0, 1, 77, 1500):
        assert baselines.sequential_select(orders, k, IDS, IDS).distinct().count() == k
        assert baselines.sequential_skip(orders, k, IDS).distinct().count() == k
    assert len(set(baselines.virtual_draws(30, 30))) == 30


def test_selection_refines(orders):
    keyed = keys.portable(orders, IDS)
    for k in (1, 10, 700, 1499, 1500, 1600):
        for edge in (2, 100_000):
            assert audit.same_rows(select.k_smallest(keyed, k, heap=0, edge=edge), select.top_k(keyed, k))
    plan = sqlface.plan_text(select.k_smallest(keyed, 700, heap=0))  # no task holds rows
    assert plan.count("FileScan") == 1 and not any(x in plan for x in ("Exchange", "TakeOrdered", "Sort"))


def test_uniform_subsets(spark, sf):
    region = io.table(spark, sf, "region").select("r_regionkey")
    times = [r["times"] for r in audit.subsets(region, 2, 2000, ["r_regionkey"]).collect()]
    # 0.1% point of chi-square with 9 degrees of freedom
    assert sum(times) == 2000 and audit.chi_square(times, 10) < 27.88


def test_failure_rate_is_below_the_bound(spark):
    runs = audit.survivors_by_seed(spark.range(5000), 500, 5000, 200, ["id"], 0.3)
    failed = runs.filter("failed").count() / 200
    exact = sum(cuts.exact_failure(500, 5000, 0.3))
    assert failed <= 0.6 and abs(failed - exact) < 0.08


def test_held_rows_as_expected(spark, sf):
    df = io.table(spark, sf, "lineitem")
    ids = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice"]
    held = audit.held_rows(df, 600, 6000, ids).first()["held"]
    want = cuts.expected("band", k=600, n=6000)["held"]
    assert abs(held - want) < 5 * want**0.5


def test_split_folds_growth_merge(orders):
    parts = {r["part"]: r["n"] for r in derive.split(orders, {"a": "0.8", "b": "0.15", "c": "0.05"}, IDS).groupBy("part").agg(F.count("*").alias("n")).collect()}
    assert parts == {"a": 1200, "b": 225, "c": 75}
    folds = [r["n"] for r in derive.folds(orders.limit(103), 5, IDS).groupBy("fold").agg(F.count("*").alias("n")).orderBy("fold").collect()]
    assert folds == [21, 21, 21, 20, 20]
    grown = band.sample(orders, k=40, ids=IDS).unionByName(derive.grow(orders, 40, 90, IDS))
    assert audit.same_rows(grown, band.sample(orders, k=90, ids=IDS))


def test_interval_covers(orders):
    truth = orders.agg(F.avg("o_totalprice")).first()[0]
    hit = 0
    for seed in range(40):
        r = estimate.interval(estimate.mean(band.sample(orders, k=150, n=1500, ids=IDS, seed=seed), F.col("o_totalprice"), 1500)).first()
        hit += r["low"] <= truth <= r["high"]
    assert hit >= 33


def test_plan_mode_repairs_failed_cuts(spark):
    rows = spark.range(3000)
    gates = set()
    for seed in range(5):
        got = band.sample(rows, 300, ids=["id"], risk=0.45, seed=seed, mode="plan", keep=("gate",)).collect()
        want = band.sample(rows, 300, ids=["id"], risk=0.45, seed=seed).collect()
        assert len(got) == 300 and {r.id for r in got} == {r.id for r in want}
        gates |= {r.gate for r in got}
    assert "repair" in gates


def test_online_takes_empty_tables(spark, orders):
    for empty in (orders.limit(0), orders.filter("false"), spark.createDataFrame([], orders.schema), orders.filter("o_orderkey < 0")):
        for counter in ("global", "local", "lagged"):
            assert online.by_rate(empty, "0.2", IDS, counter).sample.count() == 0
            assert online.by_size(empty, 5, IDS, counter).sample.count() == 0
        assert strata.by_rate(empty, ["o_orderpriority"], "0.2", IDS).sample.count() == 0
        assert strata.by_size(empty, ["o_orderpriority"], 3, ids=IDS).sample.count() == 0


def test_stream_with_failed_cuts_needs_the_stored_input(spark, orders):
    path = io.fresh_path(spark, "replay")
    stream.as_epochs(orders, f"{path}/in", F.col("o_orderkey") % 3, 3)
    src = io.stream(spark, f"{path}/in", orders.schema)
    stream.by_rate(src, 0.1, IDS, path, risk=0.999999, seed=3)
    with pytest.raises(RuntimeError):
        stream.snapshot(spark, path, p=0.1, risk=0.999999)
    got = stream.snapshot(spark, path, p=0.1, risk=0.999999, source=orders, ids=IDS, seed=3)
    assert audit.same_rows(got, band.sample(orders, p="0.1", ids=IDS, seed=3))
