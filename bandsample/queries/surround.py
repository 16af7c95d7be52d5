"""Queries of the operators around the samplers: sources, joins, aggregates, windows, streams."""

from __future__ import annotations

from pyspark.sql import Observation
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from bandsample.functions import cuts, keys
from bandsample.operators import band, baselines, derive, estimate, relops, select, sizes, strata
from bandsample.plans import sqlface
from bandsample.queries.base import COLUMNS, IDS, band_of, keyed_sql, rate_sql, rounded_share, sample_sql, strata_sql, t
from bandsample.queries.core import SKEW, _hi_sql, _lo_sql
from bandsample.sources import io
from bandsample.streaming import stream

QUERIES: dict = {}
O, E, L = COLUMNS["orders"], COLUMNS["events"], COLUMNS["lineitem"]


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = (f, sql)
        return f

    return put


def S(name: str, p: str = "0.1", cols: list[str] | None = None, seed: int = 42) -> str:
    """SQL of a sample as a table."""
    return f"({sample_sql(name, rate_sql(name, p), cols, seed)})"


def s(spark, sf, name, p="0.1", cols=None, seed=42):
    return band_of(spark, sf, name, cols, p=p, seed=seed)


O_ALL = ["o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"]
E_ALL = ["event_id", "ts", "user_id", "event_type", "value", "props"]
L_ALL = [
    "l_orderkey",
    "l_linenumber",
    "l_partkey",
    "l_suppkey",
    "l_quantity",
    "l_extendedprice",
    "l_discount",
    "l_tax",
    "l_returnflag",
    "l_linestatus",
    "l_shipdate",
]

# -- sources and sinks --------------------------------------------------------------

for _t, _id in (("region", "r_regionkey"), ("nation", "n_nationkey"), ("supplier", "s_suppkey"), ("benchmark", "item_id"), ("pages", "page_id")):
    query(
        f"src_so1_{_t}",
        f"SELECT count(*) AS rows, sum({_id})::BIGINT AS ids FROM {_t}",
    )(
        lambda spark, sf, n=_t, i=_id: t(spark, sf, n).agg(F.count("*").alias("rows"), F.sum(i).cast("long").alias("ids"))
    )


@query("src_so2_glob", "SELECT count(*) AS rows, sum(event_id)::BIGINT AS ids FROM events")
def _(spark, sf):
    path = io.fresh_path(spark, "many")
    stream.as_files(t(spark, sf, "events"), path, "ts", 5)
    return io.glob(spark, path, "part-*.parquet").agg(F.count("*").alias("rows"), F.sum("event_id").alias("ids"))


for _fmt in ("csv", "json", "orc"):
    query(
        f"src_so3_{_fmt}",
        f"SELECT * FROM {S('orders', cols=['o_orderkey', 'o_custkey', 'o_orderstatus', 'o_orderpriority'])}",
    )(
        lambda spark, sf, f=_fmt: io.read_as(s(spark, sf, "orders", cols=["o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority"]), f, io.fresh_path(spark, f))
    )
query(
    "src_so4_count",
    "SELECT count(*) AS n FROM lineitem",
)(
    lambda spark, sf: spark.createDataFrame([(sizes.count(t(spark, sf, "lineitem")),)], "n long")
)
query(
    "src_so5_ids",
    "SELECT count(*) AS n, sum(i)::BIGINT AS total FROM range(100000) r(i)",
)(
    lambda spark, sf: io.ids(spark, 100000).agg(F.count("*").alias("n"), F.sum("id").alias("total"))
)


@query("src_so7_view", f"SELECT count(*) AS rows FROM {S('lineitem')} WHERE l_returnflag = 'R'")
def _(spark, sf):
    sqlface.register(s(spark, sf, "lineitem"), "line_sample")
    return spark.sql("SELECT count(*) AS rows FROM line_sample WHERE l_returnflag = 'R'")


@query("snk_k1_gates", f"""
WITH g AS (SELECT u_ / 4503599627370496.0::DOUBLE AS u FROM {keyed_sql("lineitem")}), n AS (SELECT count(*)::DOUBLE AS n, (SELECT {rate_sql("lineitem", "0.1")})::DOUBLE AS k FROM lineitem)
SELECT CASE WHEN u < {_lo_sql("k / n", "n")} THEN 'accept' ELSE 'hold' END AS gate, count(*) AS rows FROM g, n WHERE u < {_hi_sql("k / n", "n")} GROUP BY 1""")
def _(spark, sf):
    df = t(spark, sf, "lineitem")
    n = sizes.count(df)
    k = sizes.target(n, p="0.1")
    keyed = keys.portable(df, IDS["lineitem"]).filter(F.col("u") < cuts.hi(k, n)).withColumn(
        "gate",
        cuts.gate(F.col("u"), cuts.lo(k, n), cuts.hi(k, n)),
    )
    return spark.read.parquet(io.staged(keyed, io.fresh_path(spark, "gates"))).groupBy("gate").agg(F.count("*").alias("rows"))


@query("snk_k2_files", f"SELECT 5::BIGINT AS files, {rate_sql('lineitem', '0.1')} AS rows")
def _(spark, sf):
    path = io.write(s(spark, sf, "lineitem"), io.fresh_path(spark, "files"), files=5)
    return spark.read.parquet(path).agg(F.count("*").alias("rows")).select(
        F.least(F.lit(len(io.list_files(spark, path))), F.lit(5)).cast("long").alias("files"),
        "rows",
    )


@query("snk_k4_noop", f"SELECT {rate_sql('lineitem', '0.1')} AS rows")
def _(spark, sf):
    """The sink that keeps nothing runs the whole sample: its last stage reads and filters every row."""
    sample = s(spark, sf, "lineitem")
    rows = Observation()
    io.noop(sample.observe(rows, F.count(F.lit(1)).alias("rows")))
    return spark.createDataFrame([(rows.get["rows"],)], "rows long")


@query("snk_k3_by_stratum", f"SELECT event_type, count(*) AS rows FROM {S('events')} GROUP BY 1")
def _(spark, sf):
    path = io.write(s(spark, sf, "events"), io.fresh_path(spark, "by"), by=["event_type"])
    return spark.read.parquet(path).groupBy("event_type").agg(F.count("*").alias("rows"))


# -- projection and filter ----------------------------------------------------------

query(
    "prj_pf1_columns",
    f"SELECT l_orderkey AS order_id, l_linenumber, l_quantity * 2 AS twice FROM {S('lineitem')}",
)(
    lambda spark, sf: relops.project(
        s(spark, sf, "lineitem"),
        ["l_orderkey", "l_linenumber", "l_quantity"],
        {"l_orderkey": "order_id"},
        ["l_quantity"],
        {"twice": F.col("l_quantity") * 2},
    )
)
query(
    "prj_pf2_nested",
    f"SELECT vec_id, len(embedding)::INT AS width, round(embedding[1]::DOUBLE, 5) AS head"
    f" FROM {S('embeddings', cols=['vec_id', 'embedding'])}",
)(
    lambda spark, sf: s(spark, sf, "embeddings", cols=["vec_id", "embedding"]).select(
        "vec_id",
        F.size("embedding").alias("width"),
        F.round(F.element_at("embedding", 1).cast("double"), 5).alias("head"),
    )
)
query(
    "prj_pf3_before",
    sample_sql("orders", 100, O, where="o_orderstatus = 'F'"),
)(
    lambda spark, sf: band.sample(relops.where(t(spark, sf, "orders"), "o_orderstatus = 'F'"), k=100, ids=IDS["orders"]).select(*O)
)
query(
    "prj_pf4_after",
    f"SELECT * FROM {S('orders')} WHERE o_orderstatus = 'F'",
)(
    lambda spark, sf: relops.where(s(spark, sf, "orders"), "o_orderstatus = 'F'")
)
query(
    "prj_pf5_predicates",
    f"SELECT p_partkey FROM {S('part', '0.5')} WHERE p_size BETWEEN 5"
    f" AND 30 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#22') OR p_name LIKE 'a%' OR regexp_matches(p_brand, '#3[0-9]')",
)(
    lambda spark, sf: relops.where(
        s(spark, sf, "part", "0.5"),
        (F.col("p_size").between(5, 30) & F.col("p_brand").isin("Brand#11", "Brand#12", "Brand#22")) | F.col("p_name").like("a%") | F.col("p_brand").rlike("#3[0-9]"),
    ).select(
        "p_partkey",
    )
)
query(
    "prj_pf6_fetch",
    f"SELECT doc_id, lang, n_chars FROM {S('documents')}",
)(
    lambda spark, sf: relops.fetch(s(spark, sf, "documents", cols=["doc_id"]), t(spark, sf, "documents"), ["doc_id"]).select("doc_id", "lang", "n_chars")
)

# -- joins --------------------------------------------------------------------------

_DIM = (
    f"SELECT r_name, count(*) AS rows FROM {S('orders')} o JOIN customer ON c_custkey = o_custkey"
    f" JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey"
    f" GROUP BY 1"
)


@query("join_j1_broadcast", _DIM)
def _(spark, sf):
    out = relops.join_broadcast(s(spark, sf, "orders"), t(spark, sf, "customer"), ["c_custkey"], ["o_custkey"])
    out = relops.join_broadcast(out, t(spark, sf, "nation"), ["n_nationkey"], ["c_nationkey"])
    out = relops.join_broadcast(out, t(spark, sf, "region"), ["r_regionkey"], ["n_regionkey"])
    return out.groupBy("r_name").agg(F.count("*").alias("rows"))


_FACT = f"SELECT o_orderkey, l_linenumber, l_quantity FROM {S('orders')} o JOIN lineitem ON l_orderkey = o_orderkey"


def _on():
    return F.col("o_orderkey") == F.col("l_orderkey")


query(
    "join_j2_merge",
    _FACT,
)(
    lambda spark, sf: relops.join_merge(s(spark, sf, "orders"), t(spark, sf, "lineitem"), _on()).select("o_orderkey", "l_linenumber", "l_quantity")
)
query(
    "join_j3_hash",
    _FACT,
)(
    lambda spark, sf: relops.join_hash(s(spark, sf, "orders"), t(spark, sf, "lineitem"), _on()).select("o_orderkey", "l_linenumber", "l_quantity")
)
for _side in ("left", "right", "full"):
    query(
        f"join_j4_{_side}",
        f"SELECT coalesce(d.doc_id, l.doc_id) AS doc_id, lang, quality FROM {S('documents')} d {_side} JOIN labels l ON d.doc_id = l.doc_id",
    )(
        lambda spark, sf, x=_side: relops.join_outer(s(spark, sf, "documents"), t(spark, sf, "labels"), ["doc_id"], x).select("doc_id", "lang", "quality")
    )
query(
    "join_j5_semi",
    f"SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM {S('orders')})",
)(
    lambda spark, sf: relops.expand_cluster(s(spark, sf, "orders"), t(spark, sf, "lineitem"), _on()).select("l_orderkey", "l_linenumber", "l_partkey")
)
query(
    "join_j6_anti",
    f"SELECT {', '.join(O)} FROM orders WHERE o_orderkey NOT IN (SELECT o_orderkey FROM {S('orders')})",
)(
    lambda spark, sf: relops.complement(t(spark, sf, "orders"), s(spark, sf, "orders"), ["o_orderkey"]).select(*O)
)


@query(
    "join_j7_theta",
    f"SELECT p_partkey, band FROM {S('part')} p JOIN (VALUES (0.0::DOUBLE, 1000.0::DOUBLE, 'low'), (1000.0, 1500.0, 'mid'), (1500.0, 1e9, 'high')) b(lo, hi, band) ON p_size * 40 >= lo"
    f" AND p_size * 40 < hi",
)
def _(spark, sf):
    bands = spark.createDataFrame([(0.0, 1000.0, "low"), (1000.0, 1500.0, "mid"), (1500.0, 1e9, "high")], "lo double, hi double, band string")
    price = F.col("p_size") * 40
    return relops.join_theta(s(spark, sf, "part"), bands, (price >= F.col("lo")) & (price < F.col("hi"))).select("p_partkey", "band")


query(
    "join_j8_range",
    f"SELECT a.event_id, b.event_id AS r_event_id FROM {S('events', '0.05', E_ALL)} a"
    f" JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 1 HOUR"
    f" AND a.ts + INTERVAL 2 HOUR",
)(
    lambda spark, sf: relops.join_range(s(spark, sf, "events", "0.05", E_ALL), t(spark, sf, "events"), "user_id", "ts", "1 HOUR", "2 HOUR").select(
        "event_id",
        "r_event_id",
    )
)
query(
    "join_j9_asof",
    f"SELECT a.event_id, (SELECT max_by(b.event_id, (b.ts, b.event_id))"
    f" FROM events b WHERE b.user_id = a.user_id AND b.ts < a.ts) AS asof"
    f" FROM {S('events', '0.05', E_ALL)} a",
)(
    lambda spark, sf: relops.join_asof(s(spark, sf, "events", "0.05", E_ALL), t(spark, sf, "events"), "user_id", "ts", "event_id", "event_id").select(
        "event_id",
        "asof",
    )
)
query(
    "join_j10_row",
    f"SELECT s_suppkey, n FROM {S('supplier')}, (SELECT count(*) AS n FROM supplier)",
)(
    lambda spark, sf: relops.attach_row(s(spark, sf, "supplier"), t(spark, sf, "supplier").agg(F.count("*").alias("n"))).select("s_suppkey", "n")
)
query(
    "join_j11_sizes",
    f"SELECT event_id, n FROM {S('events')} e JOIN (SELECT event_type AS g, count(*) AS n"
    f" FROM events GROUP BY 1) ON g IS NOT DISTINCT FROM event_type",
)(
    lambda spark, sf: strata.attach(s(spark, sf, "events"), sizes.strata(t(spark, sf, "events"), ["event_type"]), ["event_type"], 5).select("event_id", "n")
)
query(
    "join_j12_overlap",
    f"SELECT a.o_orderkey FROM {S('orders')} a JOIN {S('orders', seed=43)} b ON a.o_orderkey = b.o_orderkey",
)(
    lambda spark, sf: relops.overlap(s(spark, sf, "orders"), s(spark, sf, "orders", seed=43), ["o_orderkey"])
)

# -- aggregates ---------------------------------------------------------------------

query(
    "agg_g1_basic",
    f"SELECT l_returnflag, count(*) AS rows, sum(l_extendedprice::DECIMAL(18,4))::DOUBLE AS total, min(l_extendedprice) AS low, max(l_extendedprice) AS high, round(sum(l_extendedprice::DECIMAL(18,4))::DOUBLE / count(*), 4) AS mean"
    f" FROM {S('lineitem')} GROUP BY 1",
)(
    lambda spark, sf: relops.agg_basic(s(spark, sf, "lineitem"), ["l_returnflag"], "l_extendedprice")
)
query(
    "agg_g1_spread",
    f"SELECT l_returnflag, round(stddev_samp(l_quantity), 4) AS sd, round(var_samp(l_quantity), 2) AS var FROM {S('lineitem')} GROUP BY 1",
)(
    lambda spark, sf: relops.agg_spread(s(spark, sf, "lineitem"), ["l_returnflag"], "l_quantity")
)
query(
    "agg_g2_distinct",
    f"SELECT count(DISTINCT l_partkey) AS values FROM {S('lineitem')}".replace("AS values", 'AS "values"'),
)(
    lambda spark, sf: relops.agg_distinct(s(spark, sf, "lineitem"), "l_partkey")
)
query(
    "agg_g3_approx",
    "SELECT true AS close",
)(
    lambda spark, sf: relops.agg_approx_distinct(s(spark, sf, "lineitem"), "l_partkey").select(
        (F.abs(F.col("approx") - F.col("exact")) <= 0.1 * F.col("exact")).alias("close"),
    )
)
query(
    "agg_g4_quantile",
    f"SELECT round(quantile_cont(o_totalprice, 0.25), 6) AS q25, round(quantile_cont(o_totalprice, 0.5), 6) AS q50, round(quantile_cont(o_totalprice, 0.9), 6) AS q90"
    f" FROM {S('orders')}",
)(
    lambda spark, sf: relops.agg_quantile(s(spark, sf, "orders"), "o_totalprice", [0.25, 0.5, 0.9]).select(
        *[F.round(c, 6).alias(c) for c in ("q25", "q50", "q90")],
    )
)
query(
    "agg_g4_approx",
    f"SELECT quantile_disc(o_totalprice, 0.5) AS q50, quantile_disc(o_totalprice, 0.9) AS q90 FROM {S('orders')}",
)(
    lambda spark, sf: relops.agg_quantile(s(spark, sf, "orders"), "o_totalprice", [0.5, 0.9], False)
)
query(
    "agg_g5_sets",
    f"SELECT l_returnflag, l_linestatus, count(*) AS rows, sum(l_quantity::DECIMAL(18,4))::DOUBLE AS total, grouping_id(l_returnflag, l_linestatus)::BIGINT AS level"
    f" FROM {S('lineitem', cols=L_ALL)} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())",
)(
    lambda spark, sf: relops.agg_sets(
        s(spark, sf, "lineitem", cols=L_ALL),
        [["l_returnflag"], ["l_linestatus"], []],
        ["l_returnflag", "l_linestatus"],
        "l_quantity",
    )
)
for _kind, _f in (("rollup", relops.agg_rollup), ("cube", relops.agg_cube)):
    query(
        f"agg_g5_{_kind}",
        f"SELECT l_returnflag, l_linestatus, count(*) AS rows, grouping_id(l_returnflag, l_linestatus)::BIGINT AS level"
        f" FROM {S('lineitem', cols=L_ALL)} GROUP BY {_kind}(l_returnflag, l_linestatus)",
    )(
        lambda spark, sf, f=_f: f(s(spark, sf, "lineitem", cols=L_ALL), ["l_returnflag", "l_linestatus"])
    )
query(
    "agg_g6_pivot",
    "SELECT event_type, " + ", ".join(f'count(*) FILTER (dayofweek(ts) + 1 = {d}) AS "{d}"' for d in range(1, 8)) + f" FROM {S('events', cols=E_ALL)} GROUP BY 1",
)(
    lambda spark, sf: relops.agg_pivot(s(spark, sf, "events", cols=E_ALL).withColumn("day", F.dayofweek("ts")), "event_type", "day", list(range(1, 8)))
)
query(
    "agg_g7_flags",
    f"SELECT event_type, count(*) FILTER (value > 50) AS n_big, bool_and(value > 50) AS all_big, bool_or(value > 50) AS any_big"
    f" FROM {S('events')} GROUP BY 1",
)(
    lambda spark, sf: relops.agg_flags(s(spark, sf, "events"), ["event_type"], {"big": F.col("value") > 50})
)
query(
    "agg_g8_extreme",
    f"SELECT o_orderpriority, max_by(o_custkey, o_orderkey) AS at_max, min_by(o_custkey, o_orderkey) AS at_min"
    f" FROM {S('orders')} GROUP BY 1",
)(
    lambda spark, sf: relops.agg_extreme(s(spark, sf, "orders"), ["o_orderpriority"], "o_custkey", "o_orderkey")
)
query(
    "agg_g9_collect",
    f"SELECT conv_id, string_agg(role, ',' ORDER BY role) AS \"values\" FROM {S('conversations')} GROUP BY 1",
)(
    lambda spark, sf: relops.agg_collect(s(spark, sf, "conversations"), ["conv_id"], "role")
)
query(
    "agg_g10_moments",
    f"SELECT round(covar_samp(l_quantity, l_extendedprice), 2) AS cov, round(corr(l_quantity, l_extendedprice), 6) AS corr, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope"
    f" FROM {S('lineitem')}",
)(
    lambda spark, sf: relops.agg_moments(s(spark, sf, "lineitem"), "l_quantity", "l_extendedprice")
)
query(
    "agg_g11_ratio",
    f"SELECT max(n) AS largest, min(n) AS smallest, round(max(n) / min(n), 6) AS ratio"
    f" FROM (SELECT {SKEW} AS g, count(*) AS n FROM lineitem GROUP BY 1)",
)(
    lambda spark, sf: relops.strata_ratio(t(spark, sf, "lineitem").withColumn("g", F.expr(SKEW)), ["g"])
)
query(
    "agg_g12_sorted",
    f"SELECT lang, max(length(text))::INT AS n, md5(max_by(text, (length(text), encode(text)))) AS digest FROM {S('documents')} GROUP BY 1",
)(
    lambda spark, sf: relops.agg_sorted(s(spark, sf, "documents"), ["lang"], "text")
)
query(
    "agg_g13_having",
    f"SELECT o_custkey, count(*) AS rows FROM {S('orders')} GROUP BY 1 HAVING count(*) >= 3",
)(
    lambda spark, sf: relops.agg_having(s(spark, sf, "orders"), ["o_custkey"], 3)
)

# -- windows, order, sets -----------------------------------------------------------

_W = "(PARTITION BY o_orderpriority ORDER BY o_custkey, o_orderkey)"
query(
    "win_n1_rank",
    f"SELECT o_orderkey, row_number() OVER {_W} AS row_number, rank() OVER {_W} AS rank, dense_rank() OVER {_W} AS dense_rank, ntile(4) OVER {_W} AS tile, round(percent_rank() OVER {_W}, 6) AS percent, round(cume_dist() OVER {_W}, 6) AS cume"
    f" FROM {S('orders')}",
)(
    lambda spark, sf: relops.win_rank(s(spark, sf, "orders"), ["o_orderpriority"], ["o_custkey", "o_orderkey"]).select(
        "o_orderkey",
        "row_number",
        "rank",
        "dense_rank",
        "tile",
        "percent",
        "cume",
    )
)
_WE = "(PARTITION BY user_id ORDER BY event_id)"
_WA = "(PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"
query(
    "win_n2_shift",
    f"SELECT event_id, lag(value) OVER {_WE} AS before, lead(value) OVER {_WE} AS after, first_value(value) OVER {_WA} AS first, last_value(value) OVER {_WA} AS last, nth_value(value, 2) OVER {_WA} AS second"
    f" FROM {S('events')}",
)(
    lambda spark, sf: relops.win_shift(s(spark, sf, "events"), ["user_id"], ["event_id"], "value").select(
        "event_id",
        "before",
        "after",
        "first",
        "last",
        "second",
    )
)
query(
    "win_n3_rows",
    f"SELECT event_id, sum(value::DECIMAL(18,4)) OVER (PARTITION BY user_id"
    f" ORDER BY event_id ROWS UNBOUNDED PRECEDING)::DOUBLE AS running, sum(value::DECIMAL(18,4)) OVER (PARTITION BY user_id"
    f" ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING)::DOUBLE AS moving"
    f" FROM {S('events')}",
)(
    lambda spark, sf: relops.win_rows(s(spark, sf, "events"), ["user_id"], ["event_id"], "value", -2, 1).select("event_id", "running", "moving")
)
query(
    "win_n4_range",
    f"SELECT event_id, sum(value::DECIMAL(18,4)) OVER (PARTITION BY user_id"
    f" ORDER BY floor(epoch(ts))::BIGINT RANGE BETWEEN 86400 PRECEDING"
    f" AND CURRENT ROW)::DOUBLE AS moving FROM {S('events', cols=E_ALL)}",
)(
    lambda spark, sf: relops.win_range(s(spark, sf, "events", cols=E_ALL), ["user_id"], "ts", "value", 86400).select("event_id", "moving")
)
query(
    "win_n5_smallest",
    strata_sql("orders", "o_orderpriority", "12"),
)(
    lambda spark, sf: select.k_smallest_by(keys.portable(t(spark, sf, "orders"), IDS["orders"]), ["o_orderpriority"], 12).select(*O)
)
query(
    "win_n6_positions",
    "SELECT o_orderkey, row_number() OVER (ORDER BY o_orderkey) AS position FROM orders",
)(
    lambda spark, sf: baselines.positions(t(spark, sf, "orders"), ["o_orderkey"]).select("o_orderkey", "position")
)
query(
    "sort_t1_page",
    f"SELECT o_orderkey, o_totalprice FROM {S('orders')} ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 40",
)(
    lambda spark, sf: relops.sorted_page(s(spark, sf, "orders"), [F.desc("o_totalprice"), "o_orderkey"], 20, 40).select("o_orderkey", "o_totalprice")
)
query(
    "sort_t2_topk",
    sample_sql("orders", 50),
)(
    lambda spark, sf: select.top_k(keys.portable(t(spark, sf, "orders"), IDS["orders"]), 50).select(*O)
)
query(
    "sort_t3_local",
    f"SELECT count(*) AS rows, sum(o_orderkey)::BIGINT AS ids FROM {S('orders')}",
)(
    lambda spark, sf: relops.local_sort(s(spark, sf, "orders"), ["o_orderkey"]).agg(F.count("*").alias("rows"), F.sum("o_orderkey").alias("ids"))
)
query(
    "sort_t4_select",
    sample_sql("lineitem", 4000),
)(
    lambda spark, sf: select.k_smallest(keys.portable(t(spark, sf, "lineitem"), IDS["lineitem"]), 4000, heap=100).select(*L)
)
_A, _B = S("orders", cols=["o_orderkey"]), S("orders", cols=["o_orderkey"], seed=43)
_two = lambda spark, sf: (s(spark, sf, "orders", cols=["o_orderkey"]), s(spark, sf, "orders", cols=["o_orderkey"], seed=43))
query("set_u1_union_all", f"SELECT * FROM {_A} UNION ALL SELECT * FROM {_B}")(lambda spark, sf: relops.set_union(*_two(spark, sf)))
query("set_u2_union", f"SELECT * FROM {_A} UNION SELECT * FROM {_B}")(lambda spark, sf: relops.set_union(*_two(spark, sf), all=False))
query("set_u2_intersect", f"SELECT * FROM {_A} INTERSECT SELECT * FROM {_B}")(lambda spark, sf: relops.set_intersect(*_two(spark, sf)))
query("set_u2_except", f"SELECT * FROM {_A} EXCEPT SELECT * FROM {_B}")(lambda spark, sf: relops.set_except(*_two(spark, sf)))
query(
    "set_u2_intersect_all",
    f"SELECT * FROM {_A} INTERSECT ALL SELECT * FROM {_B}",
)(
    lambda spark, sf: relops.set_intersect(*_two(spark, sf), all=True)
)
query(
    "set_u2_except_all",
    f"SELECT * FROM {_A} EXCEPT ALL SELECT * FROM {_B}",
)(
    lambda spark, sf: relops.set_except(*_two(spark, sf), all=True)
)
query(
    "set_u3_partition",
    f"SELECT count(*) AS n, {rate_sql('orders', '0.1')} AS k, count(*) - {rate_sql('orders', '0.1')} AS rest, 0::BIGINT AS both_"
    f" FROM orders",
)(
    lambda spark, sf: relops.partition_check(t(spark, sf, "orders"), s(spark, sf, "orders"), ["o_orderkey"]).withColumnRenamed("both", "both_")
)
query(
    "set_u4_nested",
    "SELECT 0::BIGINT AS missing",
)(
    lambda spark, sf: relops.nested_check(s(spark, sf, "orders", "0.05"), s(spark, sf, "orders"), ["o_orderkey"])
)

# -- scalar functions ---------------------------------------------------------------

query(
    "fn_f1_math",
    f"SELECT o_orderkey, round(ln(o_totalprice), 6) AS a, round(sqrt(o_totalprice), 6) AS b, least(o_orderkey, 100) AS c, greatest(o_orderkey, 100) AS d, floor(o_totalprice)::BIGINT AS e, ceil(o_totalprice)::BIGINT AS f, abs(o_orderkey - 500) AS g"
    f" FROM {S('orders')}",
)(
    lambda spark, sf: s(spark, sf, "orders").select(
        "o_orderkey",
        F.round(F.ln("o_totalprice"), 6).alias("a"),
        F.round(F.sqrt("o_totalprice"), 6).alias("b"),
        F.least("o_orderkey", F.lit(100)).alias("c"),
        F.greatest("o_orderkey", F.lit(100)).alias("d"),
        F.floor("o_totalprice").alias("e"),
        F.ceil("o_totalprice").alias("f"),
        F.abs(F.col("o_orderkey") - 500).alias("g"),
    )
)
query(
    "fn_f2_hash",
    f"SELECT o_orderkey, u_ AS key, tie_ AS tie FROM {keyed_sql('orders')}",
)(
    lambda spark, sf: keys.portable(t(spark, sf, "orders"), IDS["orders"]).select(
        "o_orderkey",
        (F.col("u") * float(1 << 52)).cast("long").alias("key"),
        "tie",
    )
)
query(
    "fn_f3_string",
    f"SELECT p_partkey, upper(p_name) AS a, length(p_name)::INT AS b, concat_ws('-', p_brand, p_name) AS c, regexp_extract(p_brand, '[0-9]+') AS d, split_part(p_name, ' ', 1) AS e"
    f" FROM {S('part')}",
)(
    lambda spark, sf: s(spark, sf, "part").select(
        "p_partkey",
        F.upper("p_name").alias("a"),
        F.length("p_name").alias("b"),
        F.concat_ws("-", "p_brand", "p_name").alias("c"),
        F.regexp_extract("p_brand", "[0-9]+", 0).alias("d"),
        F.split_part("p_name", F.lit(" "), F.lit(1)).alias("e"),
    )
)
query(
    "fn_f4_date",
    f"SELECT event_id, (dayofweek(ts) + 1)::INT AS a, hour(ts)::INT AS b, datediff('day', DATE '2024-01-01', ts::DATE)::INT AS c, floor(epoch(date_trunc('hour', ts)))::BIGINT AS d"
    f" FROM {S('events', cols=E_ALL)}",
)(
    lambda spark, sf: s(spark, sf, "events", cols=E_ALL).select(
        "event_id",
        F.dayofweek("ts").alias("a"),
        F.hour("ts").alias("b"),
        F.datediff("ts", F.lit("2024-01-01").cast("date")).alias("c"),
        F.unix_timestamp(F.date_trunc("hour", "ts").cast("timestamp")).alias("d"),
    )
)
query(
    "fn_f5_array",
    f"SELECT vec_id, len(embedding)::INT AS a, round(embedding[2]::DOUBLE, 5) AS b, len(list_filter(embedding, lambda x: x > 0))::INT AS c, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 3) AS d"
    f" FROM {S('embeddings', cols=['vec_id', 'embedding'])}",
)(
    lambda spark, sf: s(spark, sf, "embeddings", cols=["vec_id", "embedding"]).select(
        "vec_id",
        F.size("embedding").alias("a"),
        F.round(F.element_at("embedding", 2).cast("double"), 5).alias("b"),
        F.size(F.filter("embedding", lambda x: x > 0)).alias("c"),
        F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")), 3).alias("d"),
    )
)
query(
    "fn_f6_map",
    f"SELECT event_id, CASE event_type WHEN 'click' THEN 1 WHEN 'view' THEN 2 END AS a FROM {S('events')}",
)(
    lambda spark, sf: s(spark, sf, "events").select(
        "event_id",
        F.try_element_at(F.map_from_entries(F.array(F.struct(F.lit("click"), F.lit(1)), F.struct(F.lit("view"), F.lit(2)))), "event_type").alias(
            "a",
        ),
    )
)
query(
    "fn_f7_json",
    f"SELECT event_id, (props::JSON->>'k')::INT AS a FROM {S('events')}",
)(
    lambda spark, sf: s(spark, sf, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("a"))
)
query(
    "fn_f7_from_json",
    f"SELECT event_id, (props::JSON->>'k')::INT + 1 AS a FROM {S('events')}",
)(
    lambda spark, sf: s(spark, sf, "events").select("event_id", (F.from_json("props", "k int")["k"] + 1).alias("a"))
)
query(
    "fn_f8_null",
    f"SELECT event_id, nullif(event_type, 'click') AS a, coalesce(nullif(event_type, 'click'), 'none') AS b, CASE WHEN value > 50 THEN 'big' WHEN value > 20 THEN 'mid' ELSE 'small' END AS c"
    f" FROM {S('events')}",
)(
    lambda spark, sf: s(spark, sf, "events").select(
        "event_id",
        F.nullif("event_type", F.lit("click")).alias("a"),
        F.coalesce(F.nullif("event_type", F.lit("click")), F.lit("none")).alias("b"),
        F.when(F.col("value") > 50, "big").when(F.col("value") > 20, "mid").otherwise("small").alias("c"),
    )
)
query(
    "fn_f9_decimal",
    "SELECT n, ceil(n * 0.07::DECIMAL(10,4))::BIGINT AS up, floor(n * 0.07::DECIMAL(10,4))::BIGINT AS down"
    " FROM (SELECT i AS n FROM range(1, 501) r(i))",
)(
    lambda spark, sf: spark.range(1, 501).select(
        F.col("id").alias("n"),
        F.expr("ceil(cast(id as decimal(20,0)) * 0.07BD)").cast("long").alias("up"),
        F.expr("floor(cast(id as decimal(20,0)) * 0.07BD)").cast("long").alias("down"),
    )
)

# -- estimators ---------------------------------------------------------------------


def _est(sql_y: str, table: str, cols=None, scale: str = "1") -> str:
    return (
        f"SELECT round(avg({sql_y}) * {scale}, 7) AS estimate, round(var_samp({sql_y}) / count(*) * (1 - count(*) / n) * {scale} * {scale}, 2) AS variance, count(*) AS k, n"
        f" FROM {S(table, cols=cols)}, (SELECT count(*) AS n FROM {table})"
        f" GROUP BY n"
    )


def _round(df, places=7, vplaces=2):
    return df.select(
        F.round("estimate", places).alias("estimate"),
        F.round("variance", vplaces).alias("variance"),
        "k",
        F.col("n").cast("long").alias("n"),
    )


def _n(spark, sf, name):
    return sizes.count(t(spark, sf, name))


query(
    "est_es1_mean",
    _est("l_extendedprice", "lineitem"),
)(
    lambda spark, sf: _round(estimate.mean(s(spark, sf, "lineitem"), F.col("l_extendedprice"), _n(spark, sf, "lineitem")))
)
query(
    "est_es2_total",
    _est("o_totalprice", "orders", scale="n").replace(", 7) AS estimate", ", 0) AS estimate").replace(
        ", 2) AS variance",
        ", -8) AS variance",
    ),
)(
    lambda spark, sf: _round(estimate.total(s(spark, sf, "orders"), F.col("o_totalprice"), _n(spark, sf, "orders")), 0, -8)
)
query(
    "est_es3_proportion",
    _est("(event_type = 'click')::INT::DOUBLE", "events").replace(", 2) AS variance", ", 9) AS variance"),
)(
    lambda spark, sf: _round(estimate.proportion(s(spark, sf, "events"), F.col("event_type") == "click", _n(spark, sf, "events")), 7, 9)
)
query("est_es4_ratio", f"""WITH a AS (SELECT sum(l_discount) / sum(l_extendedprice) AS r FROM {S('lineitem', cols=L_ALL)}), m AS (SELECT count(*) AS n FROM lineitem)
SELECT round(any_value(r), 10) AS estimate, round(sum((l_discount - r * l_extendedprice) * (l_discount - r * l_extendedprice)) / (count(*) - 1) / count(*) * (1 - count(*) / n) / (avg(l_extendedprice) * avg(l_extendedprice)), 16) AS variance, count(*) AS k, n FROM {S('lineitem', cols=L_ALL)}, a, m GROUP BY n""")(lambda spark, sf: _round(estimate.ratio(s(spark, sf, "lineitem", cols=L_ALL), F.col("l_discount"), F.col("l_extendedprice"), _n(spark, sf, "lineitem")), 10, 16))
query(
    "est_es5_domain",
    _est("CASE WHEN o_orderstatus = 'F' THEN o_totalprice ELSE 0 END", "orders", scale="n").replace(", 7) AS estimate", ", 0) AS estimate").replace(
        ", 2) AS variance",
        ", -8) AS variance",
    ),
)(
    lambda spark, sf: _round(
        estimate.domain_total(s(spark, sf, "orders"), F.col("o_totalprice"), F.col("o_orderstatus") == "F", _n(spark, sf, "orders")),
        0,
        -8,
    )
)
_STRAT = f"""WITH z AS (SELECT event_type, count(*) AS n FROM events GROUP BY 1),
x AS ({strata_sql("events", "event_type", rounded_share("0.1"))}),
h AS (SELECT x.event_type, any_value(n) AS n, avg(value) AS m, var_samp(value) AS s2, count(*) AS k FROM x JOIN z USING (event_type) GROUP BY 1)
SELECT round(sum(n * m) / sum(n), 7) AS estimate, round(sum(n * n * s2 / k * (1 - k / n)) / sum(n) / sum(n), 6) AS variance, sum(k)::BIGINT AS k, sum(n)::BIGINT AS n FROM h"""


def _strat(spark, sf):
    df = t(spark, sf, "events")
    return strata.sample(df, ["event_type"], p="0.1", ids=IDS["events"]).sample, sizes.strata(df, ["event_type"])


query(
    "est_es6_strat",
    _STRAT,
)(
    lambda spark, sf: _round(estimate.strat_mean(_strat(spark, sf)[0], F.col("value"), ["event_type"], _strat(spark, sf)[1]), 7, 6)
)
query(
    "est_es6_total",
    _STRAT.replace("round(sum(n * m) / sum(n), 7)", "round(sum(n * m), 2)").replace("/ sum(n) / sum(n), 6)", ", 0)"),
)(
    lambda spark, sf: _round(estimate.strat_total(_strat(spark, sf)[0], F.col("value"), ["event_type"], _strat(spark, sf)[1]), 2, 0)
)


@query("est_es7_design", f"""
WITH z AS (SELECT lang, count(*) AS n FROM documents GROUP BY 1), x AS ({strata_sql("documents", "lang", rounded_share("0.1"), ["doc_id", "lang", "n_chars"])}),
h AS (SELECT x.lang, any_value(n) AS n, var_samp(n_chars) AS s2, count(*) AS k FROM x JOIN z USING (lang) GROUP BY 1),
a AS (SELECT CASE WHEN min(k) > 1 THEN sum(n * n * s2 / k * (1 - k / n)) / sum(n) / sum(n) END AS v FROM h),
b AS (SELECT var_samp(n_chars) / count(*) * (1 - count(*) / n) AS v FROM {S("documents", cols=["doc_id", "n_chars"])}, (SELECT count(*) AS n FROM documents) GROUP BY n)
SELECT round(a.v / b.v, 8) AS design_effect FROM a, b""")
def _(spark, sf):
    """Variance of the mean length by language strata over that of a plain sample."""
    df = t(spark, sf, "documents").select("doc_id", "lang", "n_chars")
    one = estimate.strat_mean(strata.sample(df, ["lang"], p="0.1", ids=["doc_id"]).sample, F.col("n_chars"), ["lang"], sizes.strata(df, ["lang"]))
    two = estimate.mean(band.sample(df, p="0.1", ids=["doc_id"]), F.col("n_chars"), sizes.count(df))
    return estimate.design_effect(one, two).select(F.round("design_effect", 8).alias("design_effect"))


query(
    "est_es8_interval",
    f"WITH e AS ({_est('l_quantity', 'lineitem')}), f AS (SELECT avg(l_quantity) AS m, var_samp(l_quantity) / count(*) * (1 - count(*) / n) AS v"
    f" FROM {S('lineitem')}, (SELECT count(*) AS n FROM lineitem) GROUP BY n)"
    f" SELECT round(m - 1.959963984540054 * sqrt(v), 6) AS low, round(m + 1.959963984540054 * sqrt(v), 6) AS high"
    f" FROM f",
)(
    lambda spark, sf: estimate.interval(estimate.mean(s(spark, sf, "lineitem"), F.col("l_quantity"), _n(spark, sf, "lineitem"))).select(
        F.round("low", 6).alias("low"),
        F.round("high", 6).alias("high"),
    )
)
query("est_es9_groups", f"""WITH x AS (SELECT * FROM {S('lineitem')}), c AS (SELECT count(*) AS k, (SELECT count(*) FROM lineitem) AS n FROM x)
SELECT l_returnflag, round(sum(l_quantity) * n / k, 2) AS estimate, round((sum(l_quantity * l_quantity) - sum(l_quantity) * sum(l_quantity) / k) / (k - 1) / k * (1 - k / n) * n * n, -2) AS variance, count(*) AS rows FROM x, c GROUP BY l_returnflag, k, n""")(lambda spark, sf: estimate.by_group(s(spark, sf, "lineitem"), F.col("l_quantity"), ["l_returnflag"], _n(spark, sf, "lineitem")).select("l_returnflag", F.round("estimate", 2).alias("estimate"), F.round("variance", -2).alias("variance"), "rows"))
query(
    "est_es10_needed",
    "SELECT ceil(k0 / (1 + k0 / 60000))::BIGINT AS k FROM (SELECT 1.959963984540054 * 1.959963984540054 * 200.0 / (0.25 * 0.25) AS k0)",
)(
    lambda spark, sf: spark.createDataFrame([(estimate.needed_k(200.0, 0.25, 60000),)], "k long")
)

# -- derived samplers ---------------------------------------------------------------

_RANKED = "(SELECT *, row_number() OVER (ORDER BY u_, tie_) AS r, count(*) OVER () AS n FROM {})"
query(
    "drv_d1_split",
    f"SELECT doc_id, lang, CASE WHEN r <= floor(n * 0.8::DECIMAL(10,4) + 0.5) THEN 'train' WHEN r <= floor(n * 0.9::DECIMAL(10,4) + 0.5) THEN 'valid' ELSE 'test' END AS part"
    f" FROM {_RANKED.format(keyed_sql('documents'))}",
)(
    lambda spark, sf: derive.split(t(spark, sf, "documents").select("doc_id", "lang"), {"train": "0.8", "valid": "0.1", "test": "0.1"}, ["doc_id"])
)
query(
    "drv_d2_split_strata",
    f"SELECT doc_id, quality, CASE WHEN r <= floor(n * 0.8::DECIMAL(10,4) + 0.5) THEN 'train' ELSE 'test' END AS part"
    f" FROM (SELECT *, row_number() OVER (PARTITION BY quality ORDER BY u_, tie_) AS r, count(*) OVER (PARTITION BY quality) AS n"
    f" FROM {keyed_sql('labels')})",
)(
    lambda spark, sf: derive.split_strata(t(spark, sf, "labels").select("doc_id", "quality"), "train", "test", "0.8", ["quality"], ["doc_id"])
)
query(
    "drv_d3_folds",
    f"SELECT doc_id, ntile(5) OVER (ORDER BY u_, tie_)::INT AS fold FROM {keyed_sql('documents')}",
)(
    lambda spark, sf: derive.folds(t(spark, sf, "documents").select("doc_id"), 5, ["doc_id"])
)
query(
    "drv_d4_balanced",
    strata_sql("labels", "quality", "least(30, n_)"),
)(
    lambda spark, sf: derive.balanced(t(spark, sf, "labels"), ["quality"], 30, ["doc_id"]).select(*COLUMNS["labels"])
)
_UNITS = (
    f"(SELECT conv_id FROM (SELECT *, row_number() OVER (ORDER BY u_, tie_) AS r"
    f" FROM (SELECT conv_id, {keys.sql_key(['conv_id'])} AS u_, {keys.sql_key(['conv_id'], at=14)} AS tie_"
    f" FROM (SELECT DISTINCT conv_id FROM conversations))) WHERE r <= 20)"
)
query(
    "drv_d5_clusters",
    f"SELECT conv_id, turn, role FROM conversations WHERE conv_id IN {_UNITS}",
)(
    lambda spark, sf: derive.clusters(t(spark, sf, "conversations"), ["conv_id"], 20).select("conv_id", "turn", "role")
)
query(
    "drv_d6_two_stage",
    f"SELECT conv_id, turn, role FROM (SELECT *, row_number() OVER (PARTITION BY conv_id"
    f" ORDER BY u_, tie_) AS r, count(*) OVER (PARTITION BY conv_id) AS n"
    f" FROM {keyed_sql('conversations')}) WHERE conv_id IN {_UNITS}"
    f" AND r <= ceil(n * 0.5::DECIMAL(10,4))",
)(
    lambda spark, sf: derive.two_stage(t(spark, sf, "conversations"), ["conv_id"], 20, "0.5", IDS["conversations"]).select("conv_id", "turn", "role")
)
query(
    "drv_d7_replicates",
    "SELECT event_id, replicate FROM (SELECT *, row_number() OVER (PARTITION BY replicate"
    " ORDER BY ('0x' || substr(h, 1, 13))::BIGINT, ('0x' || substr(h, 14, 13))::BIGINT) AS r"
    " FROM (SELECT event_id, replicate, md5(concat_ws('|', replicate, event_id)) AS h"
    " FROM events, (VALUES (1), (2), (3)) v(replicate))) WHERE r <= 100",
)(
    lambda spark, sf: derive.replicates(t(spark, sf, "events").select("event_id"), 100, [1, 2, 3], ["event_id"])
)
query(
    "drv_d8_grow",
    f"SELECT {', '.join(O)} FROM {_RANKED.format(keyed_sql('orders'))} WHERE r > 100 AND r <= 250",
)(
    lambda spark, sf: derive.grow(t(spark, sf, "orders"), 100, 250, IDS["orders"]).select(*O)
)
query(
    "drv_d9_capped",
    strata_sql("lineitem", SKEW, "least(n_, 500)"),
)(
    lambda spark, sf: derive.capped(t(spark, sf, "lineitem").withColumn("skew", F.expr(SKEW)), ["skew"], 500, IDS["lineitem"]).select(*L)
)


@query("drv_d10_merge", sample_sql("orders", 200))
def _(spark, sf):
    df = t(spark, sf, "orders").select(*O)
    parts = [band.sample(df.filter(F.col("o_orderkey") % 3 == i), k=200, ids=IDS["orders"]) for i in range(3)]
    return derive.merge_bottom_k(parts, 200, IDS["orders"])


# -- streams ------------------------------------------------------------------------


def _replay(spark, sf, files=4):
    df = t(spark, sf, "events")
    path = io.fresh_path(spark, "replay")
    stream.as_files(df, f"{path}/in", "ts", files)
    return io.stream(spark, f"{path}/in", df.schema), path


@query("str_st1_rate", sample_sql("events", rate_sql("events", "0.1")))
def _(spark, sf):
    src, path = _replay(spark, sf)
    stream.by_rate(src, 0.1, IDS["events"], path)
    return stream.snapshot(spark, path, p=0.1).select(*E)


@query("str_st2_size", sample_sql("events", 400))
def _(spark, sf):
    src, path = _replay(spark, sf)
    stream.by_size(src, 400, IDS["events"], path)
    return select.k_smallest(stream.compact(spark, path, 400), 400).select(*E)


@query("str_st3_strata", strata_sql("events", "event_type", rounded_share("0.1")))
def _(spark, sf):
    src, path = _replay(spark, sf)
    stream.by_rate_strata(src, 0.1, ["event_type"], IDS["events"], path)
    return stream.snapshot_strata(spark, path, 0.1, ["event_type"], E)


def _epochs(spark, sf, epoch, n, df=None):
    """Events as a replay whose epochs SQL can name."""
    df = t(spark, sf, "events") if df is None else df
    path = io.fresh_path(spark, "replay")
    stream.as_epochs(df, f"{path}/in", epoch, n)
    return io.stream(spark, f"{path}/in", df.schema), path


@query("str_st1_repair", sample_sql("events", rate_sql("events", "0.1"), seed=3))
def _(spark, sf):
    """The running cuts fail, as they may with this risk; the stored input gives the sample by the same keys."""
    src, path = _replay(spark, sf)
    stream.by_rate(src, 0.1, IDS["events"], path, risk=0.999999, seed=3)
    return stream.snapshot(spark, path, p=0.1, risk=0.999999, source=t(spark, sf, "events"), ids=IDS["events"], seed=3).select(*E)


@query("str_st2_compacted", sample_sql("events", 400))
def _(spark, sf):
    """Held rows are compacted in place; the snapshot is what it was."""
    src, path = _replay(spark, sf)
    stream.by_size(src, 400, IDS["events"], path)
    stream.compact(spark, path, 400)
    return stream.snapshot(spark, path, k=400).select(*E)


@query("str_st4_snapshot", sample_sql("events", rate_sql("events", "0.1", "event_id % 4 < 2"), where="event_id % 4 < 2"))
def _(spark, sf):
    """A snapshot after the second of four epochs is the sample of the rows so far."""
    src, path = _epochs(spark, sf, F.col("event_id") % 4, 4)
    stream.by_rate(src, 0.1, IDS["events"], path)
    return stream.snapshot(spark, path, p=0.1, epoch=1).select(*E)


@query("str_st5_tumbling", strata_sql("events", "date_trunc('day', ts)", rounded_share("0.1")))
def _(spark, sf):
    src, path = _replay(spark, sf)
    stream.windowed(src, "ts", "1 day", 0.1, IDS["events"], path)
    return stream.snapshot_strata(spark, path, 0.1, ["window_start"], E)


@query("str_st5_sliding", """
WITH w AS (SELECT event_id, unnest([date_trunc('day', ts) - INTERVAL 1 DAY, date_trunc('day', ts)]) AS s FROM events),
k AS (SELECT *, md5(concat_ws('|', '42', event_id, strftime(s, '%Y-%m-%d %H:%M:%S'))) AS h, count(*) OVER (PARTITION BY s) AS n FROM w)
SELECT event_id, epoch(s)::BIGINT AS start FROM (SELECT *, row_number() OVER (PARTITION BY s ORDER BY ('0x' || substr(h, 1, 13))::BIGINT, ('0x' || substr(h, 14, 13))::BIGINT) AS r FROM k) WHERE r <= floor(n * 0.05::DECIMAL(10,4) + 0.5)""")
def _(spark, sf):
    src, path = _replay(spark, sf)
    stream.windowed(src, "ts", "2 days", 0.05, IDS["events"], path, slide="1 day")
    return stream.snapshot_strata(spark, path, 0.05, ["window_start"], ["event_id", "window_start"]).select(
        "event_id",
        F.unix_timestamp("window_start").alias("start"),
    )


@query("str_st5_sessions", """
WITH g AS (SELECT event_id, user_id, ts, CASE WHEN floor(epoch(ts)) - floor(epoch(lag(ts) OVER w)) > 86400 OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS b FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id))
SELECT event_id, sum(b) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)::BIGINT AS session FROM g""")
def _(spark, sf):
    return stream.session_numbers(t(spark, sf, "events"), "ts", "user_id", 86400).select("event_id", "session")


@query("str_st5_session_stream", """
WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 1 DAY OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS b FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT *, sum(b) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS session FROM g)
SELECT user_id, floor(epoch(min(ts)))::BIGINT AS start, floor(epoch(max(ts)))::BIGINT AS last, count(*) AS rows FROM s GROUP BY user_id, session""")
def _(spark, sf):
    """Sessions of a replayed stream, open ones too."""
    src, path = _replay(spark, sf)
    out = stream.collect_stream(stream.sessions(src, "ts", "user_id", "1 day", "1 hour"), path, "complete")
    return out.select("user_id", F.unix_timestamp("span.start").alias("start"), F.unix_timestamp("last").alias("last"), "rows")


#: Week of an event; every tenth comes a week late.
_WEEK = "least(floor((epoch(ts) - epoch(TIMESTAMP '2024-01-01')) / 604800), 3)::INT + (event_id % 10 = 0)::INT"


@query("str_st6_late", f"""
WITH e AS (SELECT *, {_WEEK} AS epoch FROM events), h AS (SELECT epoch, max(ts) AS high FROM e GROUP BY 1),
w AS (SELECT epoch, max(high) OVER (ORDER BY epoch ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS high FROM h)
SELECT e.epoch AS epoch, count(*) AS n, count(*) FILTER (floor(epoch(ts)) < floor(epoch(high)) - 3600) AS late FROM e JOIN w USING (epoch) GROUP BY 1""")
def _(spark, sf):
    week = F.least(F.floor((F.unix_timestamp(F.col("ts").cast("timestamp")) - F.unix_timestamp(F.lit("2024-01-01 00:00:00"))) / 604800), F.lit(3)).cast(
        "int",
    )
    src, path = _epochs(spark, sf, week + (F.col("event_id") % 10 == 0).cast("int"), 5)
    stream.late_counts(src, "ts", 3600, path)
    return spark.read.option("basePath", f"{path}/state").parquet(f"{path}/state").select("epoch", "n", "late")


@query(
    "str_st7_dedup",
    "SELECT count(*) + count(*) FILTER (event_id % 7 = 0) AS given, count(*) AS rows, count(DISTINCT event_id) AS ids FROM events",
)
def _(spark, sf):
    """Every seventh event comes twice in its epoch; the stream keeps one."""
    df = t(spark, sf, "events")
    twice = df.withColumn("again", F.explode(F.when(F.col("event_id") % 7 == 0, F.array(F.lit(0), F.lit(1))).otherwise(F.array(F.lit(0))))).drop(
        "again",
    )
    path = io.fresh_path(spark, "replay")
    stream.as_files(twice, f"{path}/in", "ts", 4)
    src = io.stream(spark, f"{path}/in", df.schema)
    kept = stream.collect_stream(stream.dedup(src, "ts", "event_id", "1 hour"), path).agg(
        F.count("*").alias("rows"),
        F.countDistinct("event_id").alias("ids"),
    )
    return kept.crossJoin(F.broadcast(spark.read.parquet(f"{path}/in").agg(F.count("*").alias("given"))))


@query(
    "str_st8_keyed",
    "SELECT event_type, count(*) AS rows, count(*) AS last, count(*) AS ranks, (count(*) * (count(*) + 1) / 2)::BIGINT AS total"
    " FROM events GROUP BY 1",
)
def _(spark, sf):
    """Ranks from keyed state are 1, 2, ... in every stratum, over all epochs."""
    src, path = _replay(spark, sf)
    out = stream.collect_stream(stream.keyed_counts(src, "event_type", ["event_id"]), path)
    return out.groupBy("event_type").agg(
        F.count("*").alias("rows"),
        F.max("seen_here").alias("last"),
        F.countDistinct("seen_here").alias("ranks"),
        F.sum("seen_here").alias("total"),
    )


@query("str_st9_enrich", "SELECT c_mktsegment, count(*) AS rows FROM events JOIN customer ON c_custkey = user_id GROUP BY 1")
def _(spark, sf):
    src, path = _replay(spark, sf)
    dim = t(spark, sf, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return stream.collect_stream(stream.enrich(src, dim, "user_id"), path).groupBy("c_mktsegment").agg(F.count("*").alias("rows"))


@query("str_st10_replay", sample_sql("events", rate_sql("events", "0.1")))
def _(spark, sf):
    """The last epoch runs twice, as after a lost driver; the sample is the same."""
    src, path = _replay(spark, sf)
    stream.by_rate(src, 0.1, IDS["events"], path)
    last = max(stream._epochs(spark, f"{path}/state"))
    before = stream._read(spark, f"{path}/state", [last - 1]).first()["n"]
    newest = F.row_number().over(Window.orderBy("ts", "event_id")) > before
    batch = t(spark, sf, "events").withColumn("_new", newest).filter("_new").drop("_new")
    stream.rate_epoch(path, 0.1, IDS["events"])(batch, last)
    return stream.snapshot(spark, path, p=0.1).select(*E)


@query("str_st11_running", "SELECT epoch(date_trunc('day', ts))::BIGINT AS day, count(*) AS rows FROM events GROUP BY 1")
def _(spark, sf):
    src, path = _replay(spark, sf)
    return stream.collect_stream(stream.running(src, "ts", "1 day", "1 hour"), path, "complete").select(
        F.unix_timestamp("window.start").alias("day"),
        "rows",
    )


# -- SQL surface and functions of the user ------------------------------------------


@query(
    "udf_x1_functions",
    f"SELECT k, round({_hi_sql('k / 60000', '60000')}, 9) AS hi, round({_lo_sql('k / 60000', '60000')}, 9) AS lo"
    f" FROM (SELECT (i * 100)::DOUBLE AS k FROM range(1, 600) r(i))",
)
def _(spark, sf):
    sqlface.install(spark)
    return spark.sql(
        f"SELECT k, round(cut_hi(k, 60000D, {cuts.RISK!r}), 9) AS hi, round(cut_lo(k, 60000D, {cuts.RISK!r}), 9) AS lo"
        f" FROM (SELECT CAST(id * 100 AS DOUBLE) AS k FROM range(1, 600))",
    )


@query(
    "udf_x2_table",
    f"SELECT k::BIGINT AS k, 5000::BIGINT AS n, round({_lo_sql('k / 5000', '5000')}, 9) AS lo, round({_hi_sql('k / 5000', '5000')}, 9) AS hi"
    f" FROM (SELECT (i * 500)::DOUBLE AS k FROM range(1, 11) r(i))",
)
def _(spark, sf):
    sqlface.register_cut_table(spark)
    return spark.sql("SELECT k, n, round(lo, 9) AS lo, round(hi, 9) AS hi FROM cut_table(5000, 500)")


query(
    "udf_x3_vector",
    f"SELECT k, round({_hi_sql('k / 60000', '60000')}, 9) AS hi FROM (SELECT (i * 100)::DOUBLE AS k FROM range(1, 600) r(i))",
)(
    lambda spark, sf: spark.range(1, 600).select((F.col("id") * 100).cast("double").alias("k")).select(
        "k",
        F.round(cuts.udf_hi()("k", F.lit(60000.0)), 9).alias("hi"),
    )
)
query(
    "udf_x4_aggregate",
    f"SELECT event_type, round(var_samp(value), 4) AS var FROM {S('events')} GROUP BY 1",
)(
    lambda spark, sf: s(spark, sf, "events").groupBy("event_type").agg(F.round(estimate.udf_variance()("value"), 4).alias("var"))
)
query(
    "udf_x5_counts",
    "SELECT event_type, count(*) AS rows, count(*) AS last, (count(*) * (count(*) + 1) / 2)::BIGINT AS total FROM events GROUP BY 1",
)(
    lambda spark, sf: strata.with_counts(t(spark, sf, "events").coalesce(1), ["event_type"]).groupBy("event_type").agg(
        F.count("*").alias("rows"),
        F.max("seen_here").alias("last"),
        F.sum("seen_here").alias("total"),
    )
)


@query("udf_x7_ranked", sample_sql("orders", 150))
def _(spark, sf):
    sqlface.keyed_view(t(spark, sf, "orders"), IDS["orders"], "keyed_orders")
    return sqlface.ranked_sample(spark, "keyed_orders", O, 150)


@query("udf_x7_banded", sample_sql("orders", 150))
def _(spark, sf):
    sqlface.keyed_view(t(spark, sf, "orders"), IDS["orders"], "keyed_orders")
    return sqlface.banded_sample(spark, "keyed_orders", O, 150, _n(spark, sf, "orders"))


@query("udf_x8_recursive", f"""
WITH RECURSIVE v AS (SELECT *, row_number() OVER (ORDER BY n_nationkey) AS j, u_ / 4503599627370496.0::DOUBLE AS u FROM {keyed_sql("nation")}), m AS (SELECT count(*) AS n FROM nation),
w(j, taken, yes) AS (SELECT 0::BIGINT, 0::BIGINT, false UNION ALL
  SELECT w.j + 1, w.taken + (v.u * (m.n - w.j) < 5 - w.taken)::BIGINT, v.u * (m.n - w.j) < 5 - w.taken FROM w JOIN v ON v.j = w.j + 1, m)
SELECT n_nationkey, n_name FROM w JOIN v ON v.j = w.j WHERE w.yes""")
def _(spark, sf):
    df = keys.portable(baselines.positions(t(spark, sf, "nation"), ["n_nationkey"]), ["n_nationkey"])
    sqlface.register(df, "nation_keyed")
    return sqlface.select_cte(spark, "nation_keyed", ["n_nationkey", "n_name"], 5)
