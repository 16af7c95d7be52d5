"""Queries of the paper's methods, variants, baselines and measures."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bandsample.functions import cuts, keys
from bandsample.operators import audit, band, baselines, online, sizes, strata
from bandsample.queries.base import COLUMNS, IDS, band_of, keyed_sql, rate_sql, rounded_share, sample_sql, strata_sql, t
from bandsample.sources import io

QUERIES: dict = {}
L_COLS, E_COLS = COLUMNS["lineitem"], COLUMNS["events"]
RISK = repr(cuts.RISK)
#: The six problems on lineitem: the lines of every 25th order, of every 5th and of all, at two rates, with the published numbers of tasks.
PROBLEMS = [
    ("P1", 25, 0.01, 17),
    ("P2", 25, 0.1, 17),
    ("P3", 5, 0.01, 85),
    ("P4", 5, 0.1, 85),
    ("P5", 1, 0.01, 425),
    ("P6", 1, 0.1, 425),
]
SKEW = "CASE WHEN l_orderkey % 16384 = 0 THEN 7 WHEN l_orderkey % 4096 = 0 THEN 6 WHEN l_orderkey % 1024 = 0 THEN 5 WHEN l_orderkey % 256 = 0 THEN 4 WHEN l_orderkey % 64 = 0 THEN 3 WHEN l_orderkey % 16 = 0 THEN 2 WHEN l_orderkey % 4 = 0 THEN 1 ELSE 0 END"


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = (f, sql)
        return f

    return put


# -- cuts ---------------------------------------------------------------------------


def _hi_sql(rate: str, c: str, risk: str = RISK) -> str:
    g = f"(-ln({risk}) / {c})"
    return f"least({rate} + {g} + sqrt({g} * {g} + 2 * {g} * ({rate})), 1.0)"


def _lo_sql(rate: str, c: str, risk: str = RISK) -> str:
    g = f"(-ln({risk}) / {c})"
    return f"greatest({rate} + {g} * 2 / 3 - sqrt({g} * {g} * 4 / 9 + 2 * {g} * ({rate})), 0.0)"


_LINE_ROWS = ", ".join(f"('{a}', {part}, {p!r}::DOUBLE, {m})" for a, part, p, m in PROBLEMS)
_LINES_SQL = (
    f"(SELECT problem, p, m, count(*)::DOUBLE AS n FROM lineitem, (VALUES {_LINE_ROWS}) w(problem, part, p, m)"
    f" WHERE l_orderkey % part = 0 GROUP BY problem, p, m)"
)


def problems(spark, sf):
    """problem, p, m and n, the lines counted: one pass makes a row per remainder of 25, which all parts share."""
    parts = spark.createDataFrame(PROBLEMS, "problem string, part long, p double, m int")
    counts = t(spark, sf, "lineitem").groupBy((F.col("l_orderkey") % 25).alias("rest")).agg(F.count("*").alias("rows"))
    of = counts.join(F.broadcast(parts), F.col("rest") % F.col("part") == 0)
    return of.groupBy("problem", "p", "m").agg(F.sum("rows").cast("double").alias("n"))


@query(
    "cut_table_six_problems",
    f"SELECT problem, n::BIGINT AS n, round({_hi_sql('p', 'n')}, 9) AS hi, round({_lo_sql('p', 'n')}, 9) AS lo FROM {_LINES_SQL}",
)
def _(spark, sf):
    return problems(spark, sf).select(
        "problem",
        F.col("n").cast("long").alias("n"),
        F.round(cuts.hi_rate(F.col("p"), F.col("n")), 9).alias("hi"),
        F.round(cuts.lo_rate(F.col("p"), F.col("n")), 9).alias("lo"),
    )


#: Customers as a stream in the order of their keys, j numbering them.
_STREAM_SQL = "(SELECT c_custkey, c_acctbal, row_number() OVER (ORDER BY c_custkey)::DOUBLE AS j FROM customer)"


def stream_of(spark, sf, *more):
    return baselines.positions(t(spark, sf, "customer").select("c_custkey", "c_acctbal", *more), ["c_custkey"], "j").withColumn("j", F.col("j").cast("double"))


@query(
    "cut_running_rate",
    f"SELECT c_custkey, c_acctbal, j, round({_hi_sql('0.01::DOUBLE', 'j')}, 9) AS hi, round({_lo_sql('0.01::DOUBLE', 'j')}, 9) AS lo FROM {_STREAM_SQL}",
)
def _(spark, sf):
    j, p = F.col("j"), F.lit(0.01)
    return stream_of(spark, sf).select(
        "c_custkey",
        "c_acctbal",
        "j",
        F.round(cuts.hi_rate(p, j), 9).alias("hi"),
        F.round(cuts.lo_rate(p, j), 9).alias("lo"),
    )


@query("cut_running_size", f"SELECT c_custkey, c_acctbal, j, round({_hi_sql('100 / j', 'j')}, 9) AS hi FROM {_STREAM_SQL}")
def _(spark, sf):
    return stream_of(spark, sf).select("c_custkey", "c_acctbal", "j", F.round(cuts.hi_size(F.lit(100.0), F.col("j")), 9).alias("hi"))


@query(
    "cut_size_stratum",
    f"SELECT c_custkey, c_acctbal, j, here, round({_hi_sql('(100 / j + 1 / here)', 'here')}, 9) AS hi FROM (SELECT c_custkey, c_acctbal, row_number() OVER (ORDER BY c_custkey)::DOUBLE AS j,"
    f" row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey)::DOUBLE AS here FROM customer)",
)
def _(spark, sf):
    """Nations are the strata. Places in a nation are places in the order by nation, from its first: no task holds a stratum."""
    placed = baselines.positions(stream_of(spark, sf, "c_nationkey"), ["c_nationkey", "c_custkey"], "place")
    first = placed.groupBy(F.col("c_nationkey").alias("nation")).agg(F.min("place").alias("first"))
    here = (F.col("place") - F.col("first") + 1).cast("double")
    rows = placed.join(F.broadcast(first), F.col("c_nationkey").eqNullSafe(F.col("nation"))).withColumn("here", here)
    return rows.select(
        "c_custkey",
        "c_acctbal",
        "j",
        "here",
        F.round(cuts.hi_size_stratum(F.lit(100.0), F.col("j"), F.col("here")), 9).alias("hi"),
    )


@query(
    "cut_rounding_slack",
    f"SELECT c_custkey, c_acctbal, j, round({_hi_sql('least(0.3 + 0.5 / j, 1)', 'j')}, 9) AS hi, round({_lo_sql('greatest(0.3 - 0.5 / j, 0)', 'j')}, 9) AS lo FROM {_STREAM_SQL}",
)
def _(spark, sf):
    j = F.col("j")
    up, down = cuts.rate_with_slack(F.lit(0.3), j)
    return stream_of(spark, sf).select(
        "c_custkey",
        "c_acctbal",
        "j",
        F.round(cuts.hi_rate(up, j), 9).alias("hi"),
        F.round(cuts.lo_rate(down, j), 9).alias("lo"),
    )


@query(
    "cut_expected_held",
    f"SELECT problem, round(n * ({_hi_sql('p', 'n')}) - n * ({_lo_sql('p', 'n')}), 2) AS held, round((n * ({_hi_sql('p', 'n')}) - n * ({_lo_sql('p', 'n')})) / sqrt(n * p), 4) AS per_root_k"
    f" FROM {_LINES_SQL}",
)
def _(spark, sf):
    n, p = F.col("n"), F.col("p")
    held = n * cuts.hi_rate(p, n) - n * cuts.lo_rate(p, n)
    return problems(spark, sf).select("problem", F.round(held, 2).alias("held"), F.round(held / F.sqrt(n * p), 4).alias("per_root_k"))


@query("cut_expected_online", f"""
WITH s AS (SELECT problem, p, (l_orderkey + l_partkey) % m AS task, count(*) AS rows FROM lineitem, (VALUES {_LINE_ROWS}) w(problem, part, p, m)
  WHERE l_orderkey % part = 0 GROUP BY ALL),
v AS (SELECT problem, p, unnest(range(1, rows + 1))::DOUBLE AS j FROM s)
SELECT problem, round(sum({_hi_sql("p", "j")} - {_lo_sql("p", "j")}), 2) AS held FROM v GROUP BY problem""")
def _(spark, sf):
    """Expected held rows of rate-online on the six problems, tasks as published: its running cuts summed over the rows of all tasks.

    A task's rows have the places 1 to its number of rows, so each place is evaluated once, times the tasks that reach it.
    """
    parts = spark.createDataFrame(PROBLEMS, "problem string, part long, p double, m int")
    kinds = F.broadcast(parts.select("part", "m").distinct())
    lines = t(spark, sf, "lineitem").join(kinds, F.col("l_orderkey") % F.col("part") == 0)
    task = ((F.col("l_orderkey") + F.col("l_partkey")) % F.col("m")).alias("task")
    counts = io.write_once(lines.groupBy("part", "m", task).agg(F.count("*").alias("rows")), "tasks")  # a row per task
    longest = counts.agg(F.max("rows")).first()[0] or 0
    reached = spark.range(1, longest + 1).join(F.broadcast(counts), F.col("id") <= F.col("rows")).groupBy("part", "m", "id").agg(F.count("*").alias("tasks"))
    j, p = F.col("id").cast("double"), F.col("p")
    held = F.sum((cuts.hi_rate(p, j) - cuts.lo_rate(p, j)) * F.col("tasks"))
    return reached.join(F.broadcast(parts), ["part", "m"]).groupBy("problem").agg(F.round(held, 2).alias("held"))


_BOUNDS = {
    "band": "sqrt(k)",
    "rate": "ln(n) + sqrt(k * ln(n))",
    "size": "k * (ln(n) + 1) + sqrt(k) * ln(n)",
    "strata": "sqrt(8 * p * n)",
    "strata_rate": "8 * ln(n) + sqrt(8 * p * n * ln(n))",
    "strata_size": "(k + 8) * (ln(n) + 1) + sqrt(k * 8) * ln(n)",
    "strata_size_given": "k * (ln(n) + 1) + sqrt(k * 8) * ln(n)",
}


@query(
    "cut_bounds",
    " UNION ALL ".join(f"SELECT problem, '{v}' AS variant, round({sql}, 3) AS leading FROM (SELECT problem, n, p, n * p AS k FROM {_LINES_SQL})" for v, sql in _BOUNDS.items()),
)
def _(spark, sf):
    """Leading terms of the storage bounds of all variants, eight strata."""
    n, p = F.col("n"), F.col("p")
    each = [F.struct(F.lit(v).alias("variant"), F.round(cuts.bound(v, n * p, n, 8, p), 3).alias("leading")) for v in _BOUNDS]
    return problems(spark, sf).select("problem", F.inline(F.array(*each)))


@query(
    "cut_illustration",
    f"SELECT n::BIGINT AS n, k, round(n * {_hi_sql('(k / n)', 'n')} - n * {_lo_sql('(k / n)', 'n')}, 1) AS held"
    f" FROM (SELECT count(*)::DOUBLE AS n, {rate_sql('lineitem', '0.001')} AS k FROM lineitem)",
)
def _(spark, sf):
    """A thousandth of lineitem: of a billion rows, some thousands would be held."""
    n = int(problems(spark, sf).filter("problem = 'P5'").first()["n"])
    k = sizes.target(n, p="0.001")
    return spark.createDataFrame([(n, k, round(cuts.expected("band", k=k, n=n)["held"], 1))], "n long, k long, held double")


_STRATA = {"none": "0", "skew": SKEW, "supplier": "l_suppkey"}


@query(
    "cut_risk_table",
    f"SELECT variant, strata, m, {RISK} * m * f AS total_risk, 1e-4 / (m * f) AS risk_for"
    f" FROM (VALUES ('band', 2), ('rate', 2), ('size', 1), ('strata', 2), ('strata_size', 1)) v(variant, f),"
    f" ({' UNION ALL '.join(f"SELECT '{name}' AS strata, count(*) AS m FROM (SELECT DISTINCT {g} AS g FROM lineitem)" for name, g in _STRATA.items())}) WHERE m > 0",
)
def _(spark, sf):
    """Risks by the number of strata that lineitem has: none made, those of skewed size, suppliers."""
    lines, m = t(spark, sf, "lineitem"), F.col("m")
    counted = [lines.select(F.expr(g).alias("g")).distinct().agg(F.count("*").alias("m")).select(F.lit(name).alias("strata"), "m") for name, g in _STRATA.items()]
    each = [F.struct(F.lit(v).alias("variant"), cuts.total_risk(v, m=m).alias("total_risk"), cuts.risk_for(v, 1e-4, m).alias("risk_for")) for v in ("band", "rate", "size", "strata", "strata_size")]
    return reduce(DataFrame.unionAll, counted).filter("m > 0").select("strata", "m", F.inline(F.array(*each)))


def _tails_sql(cases: str, last: str = "k + 6000") -> str:
    """Binomial tails from log-gamma, as CTEs up to `f` (n, k, risk, short, over)."""
    term = "exp(lgamma(n + 1) - lgamma(i + 1) - lgamma(n - i + 1) + i * ln({0}) + (n - i) * ln(1 - {0}))"
    return f"""c AS (SELECT n, k, risk, {_hi_sql("k::DOUBLE / n", "n::DOUBLE", "risk")} AS h, {_lo_sql("k::DOUBLE / n", "n::DOUBLE", "risk")} AS l FROM {cases}),
a AS (SELECT n, k, risk, sum({term.format("h")}) AS short FROM (SELECT *, unnest(range(greatest(k - 6000, 0), k)) AS i FROM c) GROUP BY ALL),
b AS (SELECT n, k, risk, sum({term.format("l")}) AS over FROM (SELECT *, unnest(range(k + 1, {last})) AS i FROM c) GROUP BY ALL),
f AS (SELECT n, k, risk, short, over FROM a JOIN b USING (n, k, risk))"""


_SHARES, _RISKS = ("0.1", "0.05"), (0.3, 0.05, cuts.RISK)
_CASES_SQL = (
    f"(SELECT n, floor(n * p + 0.5)::BIGINT AS k, risk FROM (SELECT count(DISTINCT o_custkey) AS n FROM orders),"
    f" (SELECT unnest([{', '.join(_SHARES)}])::DECIMAL(10,6) AS p), (SELECT unnest([{', '.join(map(repr, _RISKS))}])::DOUBLE AS risk))"
)


@query(
    "cut_exact_failure",
    f"WITH {_tails_sql(_CASES_SQL, 'least(k + 6000, n + 1)')} SELECT n, k, risk, round(short, 6) AS short, round(over, 6) AS over FROM f",
)
def _(spark, sf):
    """Exact failure chances of samples of the customers with orders, which their bounds, the risks, exceed."""
    n = t(spark, sf, "orders").agg(F.count_distinct("o_custkey")).first()[0]
    cases = [(n, sizes.target(n, p=p), r) for p in _SHARES for r in _RISKS]
    rows = [(n, k, r, *(round(x, 6) for x in cuts.exact_failure(k, n, r))) for n, k, r in cases]
    return spark.createDataFrame(rows, "n long, k long, risk double, short double, over double")


@query(
    "cut_tail_bounds",
    "SELECT t, exp(-t * t / (2 * 500.0)) AS low, exp(-t * t / (2 * 500.0 + 2 * t / 3)) AS high"
    " FROM (VALUES (10.0::DOUBLE), (50.0), (100.0)) v(t)",
)
def _(spark, sf):
    return spark.createDataFrame(
        [(x, cuts.tail_low(x, 500.0), cuts.tail_high(x, 500.0)) for x in (10.0, 50.0, 100.0)],
        "t double, low double, high double",
    )


# -- band sampler -------------------------------------------------------------------

for _name in ("lineitem", "events", "orders", "documents", "embeddings", "part", "customer", "pages", "conversations"):
    query(f"band_{_name}", sample_sql(_name, rate_sql(_name, "0.1")))(lambda spark, sf, n=_name: band_of(spark, sf, n, p="0.1"))

query("band_w1_p001", sample_sql("lineitem", rate_sql("lineitem", "0.01")))(lambda spark, sf: band_of(spark, sf, "lineitem", p="0.01"))
query("band_small_k", sample_sql("lineitem", 5))(lambda spark, sf: band_of(spark, sf, "lineitem", k=5))
query("band_k_zero", sample_sql("orders", 0))(lambda spark, sf: band_of(spark, sf, "orders", k=0))
query("band_k_eq_n", f"SELECT {', '.join(COLUMNS['orders'])} FROM orders")(lambda spark, sf: band_of(spark, sf, "orders", p="1"))
query(
    "band_filtered",
    sample_sql("lineitem", 500, where="l_shipdate >= TIMESTAMP '1995-01-01'"),
)(
    lambda spark, sf: band.sample(t(spark, sf, "lineitem").filter("l_shipdate >= TIMESTAMP_NTZ '1995-01-01'"), k=500, ids=IDS["lineitem"]).select(*L_COLS)
)
query(
    "band_staged",
    sample_sql("lineitem", rate_sql("lineitem", "0.1")),
)(
    lambda spark, sf: band_of(spark, sf, "lineitem", p="0.1", mode="staged")
)
query(
    "band_plan",
    sample_sql("lineitem", rate_sql("lineitem", "0.1")),
)(
    lambda spark, sf: band_of(spark, sf, "lineitem", p="0.1", mode="plan")
)
query(
    "band_rate_ceil",
    sample_sql("orders", "(SELECT ceil(count(*) * 0.0371::DECIMAL(10,6)) FROM orders)"),
)(
    lambda spark, sf: band_of(spark, sf, "orders", p="0.0371", rounding="ceil")
)
query("band_cap", f"SELECT {', '.join(COLUMNS['nation'])} FROM nation")(lambda spark, sf: band_of(spark, sf, "nation", k=1000, cap=True))


def _forced(spark, sf, seed, risk):
    return band.sample(t(spark, sf, "lineitem"), p="0.1", ids=IDS["lineitem"], risk=risk, seed=seed).select(*L_COLS)


query("band_repair_over", sample_sql("lineitem", rate_sql("lineitem", "0.1"), seed=3))(lambda spark, sf: _forced(spark, sf, 3, 0.999999))
query("band_repair_under", sample_sql("lineitem", rate_sql("lineitem", "0.1"), seed=4))(lambda spark, sf: _forced(spark, sf, 4, 0.999999))


@query("band_gate_counts", f"""
WITH g AS (SELECT u_ / 4503599627370496.0::DOUBLE AS u FROM {keyed_sql("lineitem")}), n AS (SELECT count(*)::DOUBLE AS n, (SELECT {rate_sql("lineitem", "0.1")})::DOUBLE AS k FROM lineitem)
SELECT CASE WHEN u < {_lo_sql("k / n", "n")} THEN 'accept' WHEN u < {_hi_sql("k / n", "n")} THEN 'hold' ELSE 'reject' END AS gate, count(*) AS rows FROM g, n GROUP BY 1""")
def _(spark, sf):
    df = t(spark, sf, "lineitem")
    n = sizes.count(df)
    k = sizes.target(n, p="0.1")
    keyed = keys.portable(df, IDS["lineitem"])
    return keyed.groupBy(cuts.gate(F.col("u"), cuts.lo(k, n), cuts.hi(k, n)).alias("gate")).agg(F.count("*").alias("rows"))


@query("band_skip", f"SELECT {rate_sql('orders', '0.05')} AS rows, {rate_sql('orders', '0.05')} AS distinct_rows, 0::BIGINT AS foreign_rows")
def _(spark, sf):
    df = t(spark, sf, "orders")
    s = io.write_once(band.sample_skip(df, sizes.target(sizes.count(df), p="0.05")), "skip")
    foreign = s.join(df, "o_orderkey", "left_anti").agg(F.count("*").alias("foreign_rows"))
    return s.agg(F.count("*").alias("rows"), F.countDistinct("o_orderkey").alias("distinct_rows")).crossJoin(foreign)


@query("band_fast_keys", f"SELECT {rate_sql('lineitem', '0.1')} AS rows")
def _(spark, sf):
    return band.sample(t(spark, sf, "lineitem"), p="0.1", ids=IDS["lineitem"], keyer="fast").agg(F.count("*").alias("rows"))


@query("band_file_keys", f"SELECT {rate_sql('lineitem', '0.1')} AS rows")
def _(spark, sf):
    return band.sample(t(spark, sf, "lineitem"), p="0.1", keyer="file").agg(F.count("*").alias("rows"))


@query("band_keep_columns", f"""
WITH k AS (SELECT *, row_number() OVER (ORDER BY u_, tie_) AS r FROM {keyed_sql("orders")})
SELECT o_orderkey, u_ / 4503599627370496.0::DOUBLE AS u, tie_ AS tie FROM k WHERE r <= 200""")
def _(spark, sf):
    return band.sample(t(spark, sf, "orders"), k=200, ids=IDS["orders"], keep=("u", "tie")).select("o_orderkey", "u", "tie")


@query("band_routed_files", f"SELECT 6::BIGINT AS files, {rate_sql('lineitem', '0.1')} AS rows")
def _(spark, sf):
    path = io.fresh_path(spark, "routed")
    band.routed(t(spark, sf, "lineitem"), path, 6, p="0.1", ids=IDS["lineitem"])
    return spark.read.parquet(path).agg(F.count("*").alias("rows")).select(
        F.lit(len(io.list_files(spark, path))).cast("long").alias("files"),
        "rows",
    )


# -- online variants ----------------------------------------------------------------


def in_files(spark, sf, name, files=8):
    """A table as several files, as large tables are: the lagged counter takes them in waves."""
    return io.write_once(t(spark, sf, name).repartition(files), "files")


for _counter in ("global", "local", "lagged"):
    query(
        f"rate_online_{_counter}",
        sample_sql("lineitem", rate_sql("lineitem", "0.05")),
    )(
        lambda spark, sf, c=_counter: online.by_rate(in_files(spark, sf, "lineitem"), "0.05", IDS["lineitem"], c, wave=2).sample.select(*L_COLS)
    )
    query(
        f"size_online_{_counter}",
        sample_sql("lineitem", 600),
    )(
        lambda spark, sf, c=_counter: online.by_size(in_files(spark, sf, "lineitem"), 600, IDS["lineitem"], c, wave=2).sample.select(*L_COLS)
    )
query(
    "rate_online_tightened",
    sample_sql("lineitem", rate_sql("lineitem", "0.05")),
)(
    lambda spark, sf: online.by_rate(t(spark, sf, "lineitem").repartition(8), "0.05", IDS["lineitem"], tighten=True).sample.select(*L_COLS)
)
query(
    "size_online_tightened",
    sample_sql("lineitem", 600),
)(
    lambda spark, sf: online.by_size(t(spark, sf, "lineitem"), 600, IDS["lineitem"], tighten=True).sample.select(*L_COLS)
)


@query("size_online_compacted", sample_sql("lineitem", 600))
def _(spark, sf):
    run = keys.portable(t(spark, sf, "lineitem"), IDS["lineitem"])
    parts = [online.compact(run.filter(F.col("l_orderkey") % 3 == i), 600) for i in range(3)]
    return online.compact(parts[0].unionByName(parts[1]).unionByName(parts[2]), 600).select(*L_COLS)


# -- strata -------------------------------------------------------------------------


def _strata(table, by, p="0.1", columns=None, extra=None, **how):
    def run(spark, sf):
        df = t(spark, sf, table)
        df = df.withColumns({c: F.expr(e) for c, e in extra.items()}) if extra else df
        return strata.sample(df, by, p=p, ids=IDS[table], **how).sample.select(*(columns or COLUMNS[table]))

    return run


query("strata_event_type", strata_sql("events", "event_type", rounded_share("0.1")))(_strata("events", ["event_type"]))
query(
    "strata_weekday",
    strata_sql("events", "dayofweek(ts)", rounded_share("0.1")),
)(
    _strata("events", ["weekday"], extra={"weekday": "dayofweek(ts)"})
)
query("strata_priority", strata_sql("orders", "o_orderpriority", rounded_share("0.1")))(_strata("orders", ["o_orderpriority"]))
query(
    "strata_flagstatus",
    strata_sql("lineitem", "l_returnflag, l_linestatus", rounded_share("0.1")),
)(
    _strata("lineitem", ["l_returnflag", "l_linestatus"])
)
query("strata_lang", strata_sql("documents", "lang", rounded_share("0.1")))(_strata("documents", ["lang"]))
query("strata_quality", strata_sql("labels", "quality", rounded_share("0.1")))(_strata("labels", ["quality"]))
query("strata_brand", strata_sql("part", "p_brand", rounded_share("0.1")))(_strata("part", ["p_brand"]))
query("strata_label", strata_sql("embeddings", "label", rounded_share("0.1")))(_strata("embeddings", ["label"]))
query("strata_skew8", strata_sql("lineitem", SKEW, rounded_share("0.01")))(_strata("lineitem", ["skew"], p="0.01", extra={"skew": SKEW}))
query(
    "strata_rate_online",
    strata_sql("events", "event_type", rounded_share("0.1")),
)(
    lambda spark, sf: strata.by_rate(t(spark, sf, "events").repartition(6), ["event_type"], "0.1", IDS["events"]).sample.select(*E_COLS)
)
query(
    "strata_rate_online_tightened",
    strata_sql("events", "event_type", rounded_share("0.1")),
)(
    lambda spark, sf: strata.by_rate(t(spark, sf, "events").repartition(6), ["event_type"], "0.1", IDS["events"], tighten=True).sample.select(*E_COLS)
)

for _counter in ("global", "lagged"):
    query(
        f"strata_rate_online_{_counter}",
        strata_sql("events", "event_type", rounded_share("0.1")),
    )(
        lambda spark, sf, c=_counter: strata.by_rate(in_files(spark, sf, "events", 6), ["event_type"], "0.1", IDS["events"], counter=c, wave=2).sample.select(*E_COLS)
    )

_REMAINDER = """
WITH s AS (SELECT {by} AS g, count(*) AS n FROM {table} GROUP BY 1),
a AS (SELECT g, n, ({k} * n // sum(n) OVER ())::BIGINT AS whole, ({k} * n % sum(n) OVER ())::BIGINT AS rest FROM s),
k AS (SELECT g, n, whole + CASE WHEN row_number() OVER (ORDER BY rest DESC, g NULLS LAST) <= {k} - sum(whole) OVER () THEN 1 ELSE 0 END AS k_i FROM a)"""


_SHARED = _REMAINDER.format(by="event_type", table="events", k=700) + f" SELECT {', '.join(E_COLS)} FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY u_, tie_) AS r FROM {keyed_sql('events')}) e JOIN k ON k.g = e.event_type WHERE r <= k_i"
_GIVEN = strata_sql("events", "event_type", "CASE event_type WHEN 'click' THEN 50 WHEN 'view' THEN 120 ELSE 0 END")


def _size_online(spark, sf, counter, given):
    how = {"k_by": spark.createDataFrame([("click", 50), ("view", 120)], "event_type string, k_i long")} if given else {"k": 700}
    return strata.by_size(in_files(spark, sf, "events", 6), ["event_type"], ids=IDS["events"], counter=counter, wave=2, **how).sample.select(
        *E_COLS,
    )


for _counter, _end_of in (("local", ""), ("global", "_global"), ("lagged", "_lagged")):
    query(f"strata_size_online{_end_of}", _SHARED)(lambda spark, sf, c=_counter: _size_online(spark, sf, c, False))
    query(f"strata_size_given{_end_of}", _GIVEN)(lambda spark, sf, c=_counter: _size_online(spark, sf, c, True))


query(
    "strata_alloc_prop",
    _REMAINDER.format(by="p_brand", table="part", k=333) + " SELECT g AS p_brand, n, k_i::BIGINT AS k_i FROM k",
)(
    lambda spark, sf: sizes.allocate(sizes.strata(t(spark, sf, "part"), ["p_brand"]), ["p_brand"], k=333)
)
query(
    "strata_alloc_equal",
    "SELECT p_brand, count(*) AS n, least(count(*), 75) AS k_i FROM part GROUP BY 1",
)(
    lambda spark, sf: sizes.allocate(sizes.strata(t(spark, sf, "part"), ["p_brand"]), ["p_brand"], "equal", k=75)
)
query(
    "strata_alloc_capped",
    "SELECT event_type, count(*) AS n, least(count(*), 1000) AS k_i FROM events GROUP BY 1",
)(
    lambda spark, sf: sizes.allocate(sizes.strata(t(spark, sf, "events"), ["event_type"]), ["event_type"], "capped", cap=1000)
)


@query(
    "strata_alloc_custom",
    "SELECT event_type, count(*) AS n, CASE event_type WHEN 'click' THEN least(7, count(*)) ELSE 0 END::BIGINT AS k_i"
    " FROM events GROUP BY 1",
)
def _(spark, sf):
    wanted = spark.createDataFrame([("click", 7)], "event_type string, k_i long")
    return sizes.allocate(sizes.strata(t(spark, sf, "events"), ["event_type"]), ["event_type"], "custom", k_by=wanted)


@query("strata_small_groups", strata_sql("events", "event_type", "20"))
def _(spark, sf):
    return strata.small_groups(t(spark, sf, "events").select(*E_COLS), ["event_type"], 20, IDS["events"])


@query("strata_held_ratio", f"""
WITH e AS (SELECT {SKEW} AS g, u_ / 4503599627370496.0::DOUBLE AS u FROM {keyed_sql("lineitem")}),
s AS (SELECT g, count(*)::DOUBLE AS n, floor(count(*) * 0.01::DECIMAL(10,6) + 0.5)::DOUBLE AS k FROM e GROUP BY g),
h AS (SELECT s.g, any_value(s.n) AS n, count(*) FILTER (u < {_hi_sql("s.k / s.n", "s.n")} AND u >= {_lo_sql("s.k / s.n", "s.n")} AND s.k > 0) AS w FROM e JOIN s ON s.g = e.g GROUP BY s.g)
SELECT round(max(n) / min(n), 6) AS data_ratio, round(max(w) / min(CASE WHEN w > 0 THEN w END)::DOUBLE, 6) AS held_ratio, sum(w)::BIGINT AS held FROM h""")
def _(spark, sf):
    df = t(spark, sf, "lineitem").withColumn("skew", F.expr(SKEW))
    run = strata.sample(df, ["skew"], p="0.01", ids=IDS["lineitem"], risk=cuts.RISK)
    out = audit.load_ratio(run.strata)
    return out.select(F.round("data_ratio", 6).alias("data_ratio"), F.round("held_ratio", 6).alias("held_ratio"), "held")


# -- baselines ----------------------------------------------------------------------


def _drawn(k=6):
    return ", ".join(f"({x})" for x in baselines.virtual_draws(25, k))


query(
    "draw_by_draw_nation",
    f"SELECT n_nationkey, n_name FROM (SELECT *, row_number() OVER (ORDER BY n_nationkey) AS r"
    f" FROM nation) WHERE r IN (SELECT x FROM (VALUES {_drawn()}) v(x))",
)(
    lambda spark, sf: baselines.draw_by_draw(t(spark, sf, "nation"), 6, ["n_nationkey"]).select("n_nationkey", "n_name")
)


@query("draw_and_remove_region", f"""
WITH a AS (SELECT r_regionkey, r_name FROM region ORDER BY {keys.sql_key(["r_regionkey"], 42)}, {keys.sql_key(["r_regionkey"], 42, 14)} LIMIT 1),
b AS (SELECT r_regionkey, r_name FROM region WHERE r_regionkey NOT IN (SELECT r_regionkey FROM a) ORDER BY {keys.sql_key(["r_regionkey"], 43)}, {keys.sql_key(["r_regionkey"], 43, 14)} LIMIT 1)
SELECT * FROM a UNION ALL SELECT * FROM b""")
def _(spark, sf):
    return baselines.draw_and_remove(t(spark, sf, "region").select("r_regionkey", "r_name"), 2, ["r_regionkey"])


_WALK = f"""
WITH RECURSIVE v AS (SELECT *, row_number() OVER (ORDER BY s_suppkey) AS j, u_ / 4503599627370496.0::DOUBLE AS u FROM {keyed_sql("supplier")}), m AS (SELECT count(*) AS n FROM supplier),
w(j, taken, yes) AS (SELECT 0::BIGINT, 0::BIGINT, false UNION ALL
  SELECT w.j + 1, w.taken + (v.u * (m.n - w.j) < 10 - w.taken)::BIGINT, v.u * (m.n - w.j) < 10 - w.taken FROM w JOIN v ON v.j = w.j + 1, m)
SELECT s_suppkey, s_name, s_nationkey FROM w JOIN v ON v.j = w.j WHERE w.yes"""
query(
    "seqselect_supplier",
    _WALK,
)(
    lambda spark, sf: baselines.sequential_select(t(spark, sf, "supplier"), 10, ["s_suppkey"], IDS["supplier"]).select(*COLUMNS["supplier"])
)


@query("seqselect_skip", "SELECT 500::BIGINT AS rows, 500::BIGINT AS distinct_rows")
def _(spark, sf):
    return baselines.sequential_skip(t(spark, sf, "orders"), 500, ["o_orderkey"]).agg(
        F.count("*").alias("rows"),
        F.countDistinct("o_orderkey").alias("distinct_rows"),
    )


_RESERVOIR = f"""
WITH v AS (SELECT *, row_number() OVER (ORDER BY o_orderkey) AS j, u_ / 4503599627370496.0::DOUBLE AS u FROM {keyed_sql("orders")}),
a AS (SELECT *, CASE WHEN j <= 300 THEN j ELSE floor(u * j)::BIGINT + 1 END AS slot FROM v),
b AS (SELECT *, row_number() OVER (PARTITION BY slot ORDER BY j DESC) AS r FROM a WHERE slot <= 300)
SELECT {", ".join(COLUMNS["orders"])} FROM b WHERE r = 1"""
query(
    "reservoir_orders",
    _RESERVOIR,
)(
    lambda spark, sf: baselines.reservoir(t(spark, sf, "orders"), 300, ["o_orderkey"], IDS["orders"]).select(*COLUMNS["orders"])
)
query(
    "reservoir_one_task",
    _RESERVOIR,
)(
    lambda spark, sf: baselines.reservoir_one_task(t(spark, sf, "orders"), 300, ["o_orderkey"], IDS["orders"]).select(*COLUMNS["orders"])
)
for _plan in ("topk", "naive", "select"):
    query(
        f"fullsort_{_plan}",
        sample_sql("lineitem", rate_sql("lineitem", "0.1")),
    )(
        lambda spark, sf, p=_plan: baselines.full_sort(t(spark, sf, "lineitem"), ids=IDS["lineitem"], p="0.1", plan=p).select(*L_COLS)
    )
query(
    "fullsort_strata",
    strata_sql("lineitem", "l_returnflag, l_linestatus", "100"),
)(
    lambda spark, sf: baselines.full_sort_strata(t(spark, sf, "lineitem"), ["l_returnflag", "l_linestatus"], 100, IDS["lineitem"]).select(*L_COLS)
)
query(
    "bernoulli_keyed",
    f"SELECT {', '.join(L_COLS)} FROM {keyed_sql('lineitem')} WHERE u_ / 4503599627370496.0::DOUBLE < 0.1::DOUBLE",
)(
    lambda spark, sf: baselines.bernoulli_keyed(t(spark, sf, "lineitem"), 0.1, IDS["lineitem"]).select(*L_COLS)
)


@query("take_sample", "SELECT 40::BIGINT AS rows, 40::BIGINT AS distinct_rows, 0::BIGINT AS foreign_rows")
def _(spark, sf):
    df = t(spark, sf, "orders")
    s = baselines.take_sample(df, 40)
    foreign = s.join(df, "o_orderkey", "left_anti").agg(F.count("*").alias("foreign_rows"))
    return s.agg(F.count("*").alias("rows"), F.countDistinct("o_orderkey").alias("distinct_rows")).crossJoin(foreign)


query("bernoulli")(lambda spark, sf: baselines.bernoulli(t(spark, sf, "lineitem"), 0.1).select(*L_COLS))
query(
    "bernoulli_by",
)(
    lambda spark, sf: baselines.bernoulli_by(t(spark, sf, "events"), "event_type", {"click": 0.5, "view": 0.1}).select(*E_COLS)
)
query(
    "tablesample",
)(
    lambda spark, sf: (t(spark, sf, "orders").createOrReplaceTempView("orders_all"), spark.sql("SELECT * FROM orders_all TABLESAMPLE (10 PERCENT) REPEATABLE (42)").select(*COLUMNS["orders"]))[1]
)
query("random_split")(lambda spark, sf: t(spark, sf, "orders").randomSplit([0.8, 0.2], 42)[1].select(*COLUMNS["orders"]))


# -- measures -----------------------------------------------------------------------


@query("measure_held_rows", f"""
WITH e AS (SELECT u_ / 4503599627370496.0::DOUBLE AS u FROM {keyed_sql("lineitem")}), m AS (SELECT count(*)::DOUBLE AS n FROM lineitem), p AS (SELECT * FROM (VALUES (0.01::DOUBLE), (0.1::DOUBLE)) v(p)),
c AS (SELECT p, floor(n * p + 0.5) AS k, n FROM m, p)
SELECT p, count(*) FILTER (u < {_hi_sql("k / n", "n")}) AS survivors, count(*) FILTER (u < {_lo_sql("k / n", "n")}) AS accepted,
       round((count(*) FILTER (u < {_hi_sql("k / n", "n")}) - count(*) FILTER (u < {_lo_sql("k / n", "n")})) / sqrt(any_value(k)), 6) AS per_root_k
FROM e, c GROUP BY p""")
def _(spark, sf):
    df = t(spark, sf, "lineitem")
    n, out = sizes.count(df), None
    for p in (0.01, 0.1):
        k = sizes.target(n, p=p)
        row = audit.held_rows(df, k, n, IDS["lineitem"]).select(
            F.lit(p).alias("p"),
            "survivors",
            "accepted",
            F.round("per_root_k", 6).alias("per_root_k"),
        )
        out = row if out is None else out.unionByName(row)
    return out


def in_tasks(df, m, key, ids):
    """A table as m tasks, each with its rows in the order of `ids`: SQL can number the rows alike.

    They are the tasks of one exchange, which no size of files or partitions splits or joins.
    """
    return df.repartitionById(m, F.pmod(key, F.lit(m)).cast("int")).sortWithinPartitions(*ids)


def _tasks_sql(name: str, key: str, ms: tuple, by: str = "") -> str:
    """Every row of a table with its key and its place in its task, for each number of tasks."""
    ids = ", ".join(IDS[name])
    here = f", row_number() OVER (PARTITION BY m, ({key}) % m, {by} ORDER BY {ids})::DOUBLE AS here" if by else ""
    return (
        f"SELECT *, u_ / 4503599627370496.0::DOUBLE AS u, row_number() OVER (PARTITION BY m, ({key}) % m"
        f" ORDER BY {ids})::DOUBLE AS j{here} FROM {keyed_sql(name)}, (VALUES {', '.join(f'({m})' for m in ms)}) w(m)"
    )


_UP, _DOWN = "least(p + 0.5 / j, 1)", "greatest(p - 0.5 / j, 0)"


@query("measure_held_online", f"""
WITH p AS (SELECT * FROM (VALUES (0.01::DOUBLE), (0.1::DOUBLE)) v(p)), e AS ({_tasks_sql("lineitem", "l_orderkey + l_partkey", (1, 4, 17))}),
k AS (SELECT p, floor(n * p + 0.5) AS k, n FROM p, (SELECT count(*)::DOUBLE AS n FROM lineitem))
SELECT p, m::INT AS tasks, count(*) FILTER (u < {_hi_sql(_UP, "j")} AND u >= {_lo_sql(_DOWN, "j")}) AS held FROM e, p GROUP BY p, m
UNION ALL SELECT p, 0, count(*) FILTER (u < {_hi_sql("k / n", "n")} AND u >= {_lo_sql("k / n", "n")}) FROM e, k WHERE m = 1 GROUP BY p""")
def _(spark, sf):
    """Held rows of rate-online by number of tasks, beside the band's (0 tasks): more tasks hold more."""
    df, ids = t(spark, sf, "lineitem"), IDS["lineitem"]
    n, rows = sizes.count(df), []
    drawn = io.write_once(keys.portable(df.select(*ids), ids), "drawn")  # all cores draw, then few tasks sort and gate
    tables = {m: in_tasks(drawn, m, F.col("l_orderkey") + F.col("l_partkey"), ids) for m in (1, 4, 17)}
    for p in (0.01, 0.1):
        rows.append((p, 0, audit.held_rows(df, sizes.target(n, p=p), n, ids).first()["held"]))
        rows += [(p, m, online.by_rate(table, p, keyer="drawn").held) for m, table in tables.items()]
    return spark.createDataFrame(rows, "p double, tasks int, held long")


@query("measure_counter_overhead", f"""
WITH e AS (SELECT *, (l_orderkey + l_partkey) % 8 AS f FROM ({_tasks_sql("lineitem", "l_orderkey + l_partkey", (8,))})),
g AS (SELECT *, row_number() OVER (ORDER BY f, j)::DOUBLE AS all_ FROM e)
SELECT c AS counter, count(*) FILTER (u < CASE c WHEN 'local' THEN {_hi_sql("600 / j", "j")} ELSE {_hi_sql("600 / all_", "all_")} END) AS held FROM g, (VALUES ('global'), ('lagged'), ('local')) v(c) GROUP BY c""")
def _(spark, sf):
    """Held rows of the size-online sampler by kind of counter; waves of one file lag by nothing."""
    df, ids, rows = t(spark, sf, "lineitem"), IDS["lineitem"], []
    key = F.pmod(F.col("l_orderkey") + F.col("l_partkey"), F.lit(8))
    path = io.fresh_path(spark, "waves")
    for i in range(8):
        df.filter(key == i).coalesce(1).sortWithinPartitions(*ids).write.parquet(f"{path}/{i}")
    files = spark.read.schema(df.schema).parquet(*[f"{path}/{i}" for i in range(8)])
    one = df.repartition(1).withColumn("f", key).sortWithinPartitions("f", *ids).drop("f")
    tables = {"global": one, "lagged": files, "local": in_tasks(df, 8, F.col("l_orderkey") + F.col("l_partkey"), ids)}
    rows = [(c, online.by_size(table, 600, ids, c, wave=1).held) for c, table in tables.items()]
    return spark.createDataFrame(rows, "counter string, held long")


@query("measure_known_allocation", _REMAINDER.format(by="event_type", table="events", k=300) + f""",
e AS ({_tasks_sql("events", "event_id", (4,), "event_type")})
SELECT 'unknown' AS allocation, count(*) FILTER (u < {_hi_sql("(300 / j + 1 / here)", "here")}) AS held FROM e
UNION ALL SELECT 'given', count(*) FILTER (k_i > 0 AND u < {_hi_sql("k_i / here", "here")}) FROM e JOIN k ON k.g = e.event_type""")
def _(spark, sf):
    """Held rows of stratified size-online without and with known k_i."""
    whole = t(spark, sf, "events")
    df = in_tasks(whole, 4, F.col("event_id"), IDS["events"])
    k_by = sizes.allocate(sizes.strata(whole, ["event_type"]), ["event_type"], k=300).select("event_type", "k_i")
    held = lambda run: run.strata.agg(F.sum("w")).first()[0]
    one = strata.by_size(df, ["event_type"], 300, ids=IDS["events"], tighten=False)
    two = strata.by_size(df, ["event_type"], k_by=k_by, ids=IDS["events"], tighten=False)
    return spark.createDataFrame([("unknown", held(one)), ("given", held(two))], "allocation string, held long")


def _seeds_sql(source: str, ids: list[str], seeds: int, k: str, n: str, risk: str = RISK) -> str:
    """seed, survivors, accepted of every seed from the portable keys of `source`."""
    u = f"('0x' || substr(md5(concat_ws('|', seed, {', '.join(ids)})), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE"
    return f"""SELECT seed, count(*) FILTER (u < {_hi_sql("k / n", "n", risk)}) AS survivors, count(*) FILTER (u < {_lo_sql("k / n", "n", risk)}) AS accepted
FROM (SELECT seed, {u} AS u, {k} AS k, {n} AS n FROM {source}, (SELECT unnest(range({seeds})) AS seed)) GROUP BY seed"""


query("measure_density", f"SELECT *, survivors < 50000 OR accepted > 50000 AS failed FROM ({_seeds_sql('(SELECT unnest(range(1000000)) AS id)', ['id'], 4, '50000::DOUBLE', '1e6::DOUBLE')})")(
    lambda spark, sf: audit.survivors_by_seed(io.ids(spark, 1_000_000), 50_000, 1_000_000, 4, ["id"])
)
_N_LINES = "(SELECT count(*) FROM lineitem)::DOUBLE"
_K_LINES = f"floor({_N_LINES} * 0.05 + 0.5)"


@query(
    "measure_density_lineitem",
    f"SELECT *, survivors < {_K_LINES} OR accepted > {_K_LINES} AS failed"
    f" FROM ({_seeds_sql('lineitem', IDS['lineitem'], 12, _K_LINES, _N_LINES)})",
)
def _(spark, sf):
    """Survivors and accepted rows over seeds at a rate of 0.05: densities on both sides of k."""
    df = t(spark, sf, "lineitem")
    n = sizes.count(df)
    return audit.survivors_by_seed(df, sizes.target(n, p="0.05"), n, 12, IDS["lineitem"])


@query("measure_failure_rate", f"""
WITH {_tails_sql("(VALUES (60000, 6000, 0.3::DOUBLE)) v(n, k, risk)")}, s AS ({_seeds_sql('(SELECT unnest(range(60000)) AS id)', ['id'], 40, '6000::DOUBLE', '60000::DOUBLE', '0.3')})
SELECT avg((survivors < 6000 OR accepted > 6000)::INT::DOUBLE) AS failed, round(any_value(short + over), 7) AS exact, 0.6::DOUBLE AS bound FROM s, f""")
def _(spark, sf):
    """Share of failed runs at a large risk, beside the exact chance and the bound."""
    n, k, risk, seeds = 60_000, 6_000, 0.3, 40
    runs = audit.survivors_by_seed(io.ids(spark, n), k, n, seeds, ["id"], risk)
    short, over = cuts.exact_failure(k, n, risk)
    return runs.agg(F.avg(F.col("failed").cast("double")).alias("failed")).select(
        "failed",
        F.lit(round(short + over, 7)).alias("exact"),
        F.lit(2 * risk).alias("bound"),
    )


#: Points of the chi-square distribution that 1 in 1000 uniform samplers exceed, by degrees of freedom.
CHI_SQUARE = {9: 27.88, 24: 51.18}


def _replicate_sql(table: str, key: str, k: int, seeds: int) -> str:
    h = f"md5(concat_ws('|', replicate, {key}))"
    return f"""SELECT replicate, {key} FROM (SELECT replicate, {key}, row_number() OVER (PARTITION BY replicate ORDER BY ('0x' || substr({h}, 1, 13))::BIGINT, ('0x' || substr({h}, 14, 13))::BIGINT) AS r
FROM {table}, (SELECT unnest(range({seeds})) AS replicate)) WHERE r <= {k}"""


@query("measure_subsets", f"""
WITH s AS (SELECT replicate, string_agg(r_regionkey, ',' ORDER BY r_regionkey) AS subset FROM ({_replicate_sql("region", "r_regionkey", 2, 400)}) GROUP BY 1),
t AS (SELECT subset, count(*) AS times FROM s GROUP BY 1)
SELECT subset, times, (SELECT sum((times - 40) * (times - 40) / 40.0) + (10 - count(*)) * 40 FROM t) < {CHI_SQUARE[9]} AS uniform FROM t""")
def _(spark, sf):
    """How often each pair of regions is the sample of two, and whether that is as even as chance makes it."""
    found = audit.subsets(t(spark, sf, "region").select("r_regionkey"), 2, 400, ["r_regionkey"])
    return found.withColumn("uniform", F.lit(audit.chi_square([r["times"] for r in found.collect()], 10) < CHI_SQUARE[9]))


@query("measure_inclusion", f"""
WITH t AS (SELECT n_nationkey, count(*) AS times FROM ({_replicate_sql("nation", "n_nationkey", 5, 200)}) GROUP BY 1)
SELECT n_nationkey, times, (SELECT sum((times - 40) * (times - 40) / 40.0) + (25 - count(*)) * 40 FROM t) < {CHI_SQUARE[24]} AS uniform FROM t""")
def _(spark, sf):
    """How often each nation is in the sample of five, and whether that is as even as chance makes it."""
    found = audit.inclusion(t(spark, sf, "nation").select("n_nationkey"), 5, 200, ["n_nationkey"])
    return found.withColumn("uniform", F.lit(audit.chi_square([r["times"] for r in found.collect()], 25) < CHI_SQUARE[24]))


@query("measure_same_as_full_sort", "SELECT true AS same")
def _(spark, sf):
    df = t(spark, sf, "orders").select(*COLUMNS["orders"])
    same = audit.same_rows(band.sample(df, p="0.1", ids=IDS["orders"]), baselines.full_sort(df, p="0.1", ids=IDS["orders"]))
    return spark.createDataFrame([(same,)], "same boolean")


@query("measure_intermediate", "SELECT * FROM (VALUES ('full sort', 1.0::DOUBLE), ('band, routed', 0.1), ('band', 0.0)) v(plan, share)")
def _(spark, sf):
    """Share of the table's rows that an exchange wrote, from the metrics of the stages that ran."""
    df, ids = t(spark, sf, "lineitem").repartition(4), IDS["lineitem"]
    df = io.write_once(df, "input")
    n = sizes.count(df)
    k = sizes.target(n, p="0.1")
    runs = {
        "full sort": lambda: io.noop(baselines.full_sort(df, k, ids, plan="naive")),
        "band, routed": lambda: band.routed(df, io.fresh_path(spark, "routed"), 4, k, n=n, ids=ids),
        "band": lambda: io.noop(band.sample(df, k=k, n=n, ids=ids)),
    }
    rows = [(name, round(audit.stages(spark, run).shuffle_records / n, 1)) for name, run in runs.items()]
    return spark.createDataFrame(rows, "plan string, share double")


_SIZES = (10_000, 100_000, 400_000)


@query(
    "measure_scaling_held",
    " UNION ALL ".join(f"SELECT {n}::BIGINT AS n, count(*) FILTER (u < {_hi_sql('0.01::DOUBLE', f'{n}::DOUBLE')} AND u >= {_lo_sql('0.01::DOUBLE', f'{n}::DOUBLE')}) AS held FROM (SELECT {keys.sql_key(['id'])} / 4503599627370496.0::DOUBLE AS u FROM (SELECT unnest(range({n})) AS id))" for n in _SIZES),
)
def _(spark, sf):
    """Held rows of the band sampler as the population grows, at one rate: as its root."""
    rows = [(n, audit.held_rows(io.ids(spark, n), n // 100, n, ["id"]).first()["held"]) for n in _SIZES]
    return spark.createDataFrame(rows, "n long, held long")


@query("measure_scaling")
def _(spark, sf):
    """Seconds of the band sampler on lineitem once, twice and four times, tasks in proportion, at two rates."""
    rows, one = [], t(spark, sf, "lineitem")
    for m in (1, 2, 4):
        whole = one.withColumn("copy", F.explode(F.sequence(F.lit(1), F.lit(m))))
        df = io.write_once(whole.repartition(2 * m), "times")
        n = sizes.count(df)
        for p in (0.01, 0.1):
            k = sizes.target(n, p=p)
            rows.append(
                (n, 2 * m, p, audit.timed(lambda df=df, n=n, k=k: band.sample(df, k=k, n=n, ids=[*IDS["lineitem"], "copy"], keyer="fast"))),
            )
    return spark.createDataFrame(rows, "n long, tasks int, p double, seconds double")


@query("measure_times")
def _(spark, sf):
    """Seconds of the five methods on lineitem at two rates.

    The two sequential methods have a parallel part, in which rows are drawn keys and brought
    to one task in order, and a part that one task does alone, which is timed apart.
    """
    df, rows = io.write_once(t(spark, sf, "lineitem").repartition(4), "input"), []
    n = sizes.count(df)
    order, ids = ["l_orderkey"], IDS["lineitem"]
    alone = audit.timed(lambda: keys.fast(df, ids).repartition(1).sortWithinPartitions(*order))
    for p in (0.01, 0.1):
        k = sizes.target(n, p=p)
        for name, make in (
            ("sequential selection", lambda: baselines.sequential_select(df, k, order, ids, n, keyer="fast")),
            ("reservoir", lambda: baselines.reservoir_one_task(df, k, order, ids, keyer="fast")),
            ("full sort", lambda: baselines.full_sort(df, k, ids, keyer="fast", plan="naive")),
            ("band", lambda: band.sample(df, k=k, n=n, ids=ids, keyer="fast")),
            ("rate-online", lambda: online.by_rate(df, p, ids, keyer="fast").sample),
        ):
            took = audit.timed(make)
            rows.append((name, p, took, max(took - alone, 0.0) if name in ("sequential selection", "reservoir") else took))
    return spark.createDataFrame(rows, "method string, p double, seconds double, sequential_seconds double")
