"""Names shared by the query lists: identities of the tables, samples and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from bandsample.functions import keys
from bandsample.operators import band
from bandsample.sources.io import table

#: Identity columns of each table, as Spark and SQL text alike.
IDS = {
    "lineitem": ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"],
    "events": ["event_id"],
    "orders": ["o_orderkey"],
    "customer": ["c_custkey"],
    "supplier": ["s_suppkey"],
    "part": ["p_partkey"],
    "nation": ["n_nationkey"],
    "region": ["r_regionkey"],
    "documents": ["doc_id"],
    "labels": ["doc_id"],
    "embeddings": ["vec_id"],
    "pages": ["page_id"],
    "conversations": ["conv_id", "turn"],
}
#: Columns that a sample's query returns.
COLUMNS = {
    "lineitem": ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_returnflag"],
    "events": ["event_id", "user_id", "event_type", "value", "props"],
    "orders": ["o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderpriority"],
    "customer": ["c_custkey", "c_name", "c_nationkey", "c_acctbal"],
    "supplier": ["s_suppkey", "s_name", "s_nationkey"],
    "part": ["p_partkey", "p_name", "p_brand", "p_size"],
    "nation": ["n_nationkey", "n_name"],
    "region": ["r_regionkey", "r_name"],
    "documents": ["doc_id", "text", "lang", "source", "n_chars"],
    "labels": ["doc_id", "quality", "toxic"],
    "embeddings": ["vec_id", "label"],
    "pages": ["page_id", "url", "html"],
    "conversations": ["conv_id", "turn", "role", "text"],
}


def t(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return table(spark, sf, name)


def band_of(spark: SparkSession, sf: str, name: str, columns: list[str] | None = None, **how) -> DataFrame:
    return band.sample(t(spark, sf, name), ids=IDS[name], **how).select(*(columns or COLUMNS[name]))


def rate_sql(name: str, p: str, where: str = "true") -> str:
    """round(p * n) of a table, exact."""
    return f"(SELECT floor(count(*) * {p}::DECIMAL(10,6) + 0.5)::BIGINT FROM {name} WHERE {where})"


def keyed_sql(name: str, ids: list[str] | None = None, seed: int = keys.SEED, where: str = "true") -> str:
    ids = ids or IDS[name]
    return f"(SELECT *, {keys.sql_key(ids, seed)} AS u_, {keys.sql_key(ids, seed, 14)} AS tie_ FROM {name} WHERE {where})"


def sample_sql(name: str, k: str | int, columns: list[str] | None = None, seed: int = keys.SEED, where: str = "true", ids: list[str] | None = None) -> str:
    """The full sort on the same keys: what every sampler must equal."""
    names = ", ".join(columns or COLUMNS[name])
    return f"SELECT {names} FROM (SELECT *, row_number() OVER (ORDER BY u_, tie_) AS r_ FROM {keyed_sql(name, ids, seed, where)}) WHERE r_ <= {k}"


def strata_sql(name: str, by: str, k_i: str, columns: list[str] | None = None, source: str | None = None, ids: list[str] | None = None) -> str:
    """Full ranks in every stratum; k_i is SQL over n_ (the stratum's size)."""
    names = ", ".join(columns or COLUMNS[name])
    return (
        f"SELECT {names} FROM (SELECT *, row_number() OVER (PARTITION BY {by} ORDER BY u_, tie_) AS r_, count(*) OVER (PARTITION BY {by}) AS n_"
        f" FROM {keyed_sql(source or name, ids or IDS[name])}) WHERE r_ <= {k_i}"
    )


def rounded_share(p: str) -> str:
    return f"floor(n_ * {p}::DECIMAL(10,6) + 0.5)"
