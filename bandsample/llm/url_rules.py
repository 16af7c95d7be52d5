"""URL filters: pattern rules found by their rarest literal token, built from DataFrame functions only.

A rule is (rule, verdict, pattern, rank, tokens, path_rule): `pattern` is a regular expression, and
`tokens` are literal tokens that every URL it fits has as whole tokens. The index keys each rule
by the token that occurs in the fewest URLs of all; URL tokens fetch the candidate rules and
only those rules run their expression. A rule without a sure token is keyed by the empty token,
which every URL has.

Path rules are matched against `host + path`; all other rules against `host + path + query` in
lower case, the same text that is cut into tokens. `wildcard_rule` writes a rule from a line such
as `/tag/*/page/` or `^casino^` and finds its sure tokens itself.

Rule tables of up to BROADCAST_BYTES travel as one map from token to rules. Beyond, distinct URLs
and rules meet in joins by token, in which the commonest tokens are joined by broadcast.

Defined cases: a null URL, or one without "://", has empty host and path and no tokens but the
empty one; repeated rows are judged alike; an empty table gives an empty result; columns of the
input beside id and url are not read. When several rules match, the highest rank decides, then
the rule text in code point order.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from bandsample.llm import common
from bandsample.llm.common import keyed_join, parquet

#: (host, path, verdict) of the host and path rules.
PATH_RULES = (
    ("com", "/en/", "block"),
    ("example.com", "/en/7", "allow"),
    ("net", "/de/", "allow"),
    ("example.net", "/de/8", "block"),
    ("org", "/es/", "block"),
)
#: (name, wildcard line): block patterns of the method for URLs that no path rule decides.
WILDCARDS = (
    ("gambling", "^casino^"),
    ("betting", "^betting^"),
    ("login", "/login^"),
    ("login-page", "/wp-login^"),
    ("cart", "/cart^"),
    ("shopping-cart", "/shopping-cart^"),
    ("feed-copy", "^utm_source=feed^"),
    ("print-view", "^print=1^"),
    ("tag-page", "/tag/*/page/"),
    ("tags-page", "/tags/*/page/"),
    ("search-page", "/search?q="),
    ("calendar", "/calendar/*/week/"),
)
#: (name, pattern): block patterns without a sure token.
EXPRESSIONS = (
    ("ad-server", r"^([^/?#]*\.)?ads?[0-9]*\."),
    ("session", r"[?&](phpsessid|jsessionid)=[0-9a-z]+"),
)
RULE_SCHEMA = "rule string, verdict string, pattern string, rank int, tokens array<string>, path_rule boolean"
#: Estimated bytes of a rule in memory.
RULE_BYTES = 400
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_TO_LOWER = str.maketrans(_UPPER, _LOWER)
_BEST = "struct<rank:int,rule:string,verdict:string,pattern:string,path_rule:boolean>"


def path_rule(host: str, path: str, verdict: str) -> tuple:
    """A host rule fits the host and its subdomains, and paths that start with `path`.

    Sure tokens: all of the host's, and those of the path that a separator closes.
    """
    if path and not path.startswith("/"):
        raise ValueError(f"the path {path!r} starts without a slash, as no URL's does")
    host = host.translate(_TO_LOWER)
    closed = re.findall(r"[a-z0-9]+(?=[^a-z0-9])", path.translate(_TO_LOWER))
    pattern = f"^([^/?#]*\\.)?{re.escape(host)}" + (re.escape(path) if path else r"(/|\z)")
    return host + path, verdict, pattern, 1000 + len(host + path), [*re.findall("[a-z0-9]+", host), *closed], True


def wildcard_rule(name: str, line: str, verdict: str = "block", rank: int = 0) -> tuple:
    """A rule from a line: `*` is any text, `^` a separator or either end of the URL, the rest is literal.

    A literal token is sure if what stands before and after it in the line is a separator too.
    """
    line = line.translate(_TO_LOWER)
    parts = {"*": "(?s:.*)", "^": r"(^|[^a-z0-9]|\z)"}
    pattern = "".join(parts.get(c) or re.escape(c) for c in line)
    sure = [m[0] for m in re.finditer(r"(?<=[^a-z0-9*])[a-z0-9]+(?=[^a-z0-9*])", line)]
    return name, verdict, pattern, rank, sure, False


def default_rules() -> list[tuple]:
    return [
        *(path_rule(*r) for r in PATH_RULES),
        *(wildcard_rule(*r) for r in WILDCARDS),
        *((name, "block", pattern, 0, [], False) for name, pattern in EXPRESSIONS),
    ]


def lowered(text: Column | str) -> Column:
    return F.translate(text, _UPPER, _LOWER)


def url_host(url: Column) -> Column:
    """Text after the first "://" up to "/", "?", "#" or the end; A-Z lower-cased, the rest as it is."""
    return lowered(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")))


def url_path(url: Column) -> Column:
    """Text after the host up to "?", "#" or the end."""
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def url_query(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*[^?#]*(\?[^#]*)", 1), F.lit(""))


def url_tokens(subject: Column) -> Column:
    """Distinct runs of a-z and 0-9 of a lower-cased text, and the empty token that all URLs share."""
    return F.array_union(F.array(F.lit("")), F.array_distinct(F.split(subject, "[^a-z0-9]+")))


def rule_index(urls: DataFrame, rules: DataFrame, n_rules: int) -> DataFrame:
    """Each rule with `token`, its sure token of fewest URLs, counted over all of `urls` (column tokens).

    Counts are of the rules' own tokens only and grouped by as many keys.
    """
    small = n_rules * RULE_BYTES <= common.BROADCAST_BYTES
    near = F.broadcast if small else (lambda df: df)
    wanted = rules.select(F.explode("tokens").alias("token")).distinct()
    counts = urls.select(F.explode("tokens").alias("token")).join(near(wanted), "token").groupBy("token").agg(F.count("*").alias("n"))
    ranked = (
        rules.select("*", F.explode_outer("tokens").alias("token"))
        .join(near(counts), "token", "left")
        .groupBy("rule", "verdict", "pattern", "rank", "path_rule")
        .agg(F.min(F.struct(F.coalesce("n", F.lit(0)).alias("n"), F.col("token"))).alias("best"))
    )
    return ranked.select("rule", "verdict", "pattern", "rank", "path_rule", F.coalesce("best.token", F.lit("")).alias("token"))


def _by_map(urls: DataFrame, index: DataFrame) -> DataFrame:
    """Adds `best`: all candidates of a URL meet in its row, nothing is exploded or shuffled."""
    lists = index.groupBy("token").agg(F.collect_list(F.struct("rank", "rule", "verdict", "pattern", "path_rule")).alias("rules"))
    lookup = lists.agg(F.map_from_entries(F.collect_list(F.struct("token", "rules"))).alias("by_token"))
    hits = F.expr(
        "filter(flatten(transform(filter(tokens, t -> by_token[t] is not null), t -> by_token[t])),"
        " r -> regexp_like(if(r.path_rule, concat(host, path), subject), r.pattern))"
    )
    best = F.expr(f"reduce(hits, cast(null as {_BEST}), (a, r) -> if(a is null or r.rank > a.rank or (r.rank = a.rank and r.rule < a.rule), r, a))")
    return urls.crossJoin(F.broadcast(lookup)).withColumn("hits", hits).withColumn("best", best)


def _by_join(urls: DataFrame, index: DataFrame, n_rules: int) -> DataFrame:
    """Adds `best` for rule tables of any size: distinct URLs and rules meet by token."""
    parts = urls.select("host", "path", "subject", "tokens").dropDuplicates(["host", "path", "subject"])
    spread = parts.select("host", "path", "subject", F.explode("tokens").alias("token"))
    counts = spread.groupBy("token").agg(F.count("*").alias("n_of_key"))
    total = common.Staged(counts, "tokens").df
    rules = index.join(total, "token")
    n = total.agg(F.sum("n_of_key")).first()[0] or 0
    pairs = keyed_join(spread, rules, ["token"], n_rules, RULE_BYTES, n)
    hits = pairs.filter("regexp_like(if(path_rule, concat(host, path), subject), pattern)")
    order = F.struct((-F.col("rank")).alias("order"), "rule", "verdict", "path_rule")
    best = hits.groupBy("host", "path", "subject").agg(F.min(order).alias("best"))
    return urls.join(best, ["host", "path", "subject"], "left")


def judge(spark: SparkSession, pages: DataFrame, key: str = "page_id", url: str = "url", rules: list[tuple] | DataFrame | None = None) -> DataFrame:
    """host, path, the deciding path rule (or null), the verdict, and the pattern rule that blocked.

    `rules`: tuples or a table of RULE_SCHEMA, of any length; the default rules if None.
    """
    table = rules if isinstance(rules, DataFrame) else spark.createDataFrame(default_rules() if rules is None else rules, RULE_SCHEMA)
    n_rules = table.count()
    base = pages.select(pages[key].alias("page_id"), url_host(pages[url]).alias("host"), url_path(pages[url]).alias("path"), url_query(pages[url]).alias("query"))
    urls = base.withColumn("subject", lowered(F.concat("host", "path", "query")))
    urls = urls.withColumn("tokens", url_tokens(F.col("subject"))).drop("query")
    index = rule_index(urls, table, n_rules)
    found = _by_map(urls, index) if n_rules * RULE_BYTES <= common.BROADCAST_BYTES else _by_join(urls, index, n_rules)
    return found.select(
        "page_id",
        "host",
        "path",
        F.when(F.col("best.path_rule"), F.col("best.rule")).alias("rule"),
        F.coalesce("best.verdict", F.lit("allow")).alias("verdict"),
        F.when(~F.col("best.path_rule"), F.col("best.rule")).alias("pattern_rule"),
    )


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(spark, parquet(spark, sf_dir, "pages"))


def oracle() -> str:
    """DuckDB SQL of op10: every rule's expression on every URL."""
    lower = "translate({}, '" + _UPPER + "', '" + _LOWER + "')"
    q = lambda s: "'" + s.replace("'", "''") + "'"
    rows = ", ".join(f"({q(r)}, {q(v)}, {q(p)}, {rank}, {str(path).lower()})" for r, v, p, rank, _, path in default_rules())
    return f"""
WITH rules(rule, verdict, pattern, rank, path_rule) AS (VALUES {rows}),
u AS (SELECT page_id, {lower.format("coalesce(regexp_extract(url, '^.*?://([^/?#]*)', 1, 's'), '')")} AS host,
             coalesce(regexp_extract(url, '^.*?://[^/?#]*([^?#]*)', 1, 's'), '') AS path,
             coalesce(regexp_extract(url, '^.*?://[^/?#]*[^?#]*(\\?[^#]*)', 1, 's'), '') AS query,
             row_number() OVER () AS rid
      FROM pages),
hits AS (SELECT rid, u.page_id, host, path, r.*, row_number() OVER (PARTITION BY rid ORDER BY r.rank DESC NULLS LAST, r.rule) AS k
         FROM u LEFT JOIN rules r
           ON regexp_matches(CASE WHEN r.path_rule THEN host || path ELSE {lower.format("host || path || query")} END, r.pattern))
SELECT page_id, host, path, CASE WHEN path_rule THEN rule END AS rule, coalesce(verdict, 'allow') AS verdict,
       CASE WHEN NOT path_rule THEN rule END AS pattern_rule
FROM hits WHERE k = 1"""
