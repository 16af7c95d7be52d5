"""Mixing sources to target weights by Pareto order sampling, built from DataFrame functions only.

Each source gets a target of words by weight, at most `cap` times what it has; what is cut off
is shared again by weight. A document of a source whose target is f times its size is taken
floor(f) times for certain. The rest of the target is sampled with unequal probability: a
document's inclusion is in proportion to its size, c * size, where c makes the expected words
those that are wanted; documents whose inclusion would reach 1 get one more certain copy. The
others are ranked by random odds divided by inclusion odds, and the smallest ratios are taken.

The sample has a fixed size in every narrow class of document sizes: a class's number of picks
is rounded at random, and the error, in words, is carried to the next smaller class, so that a
source ends within a small document of its target. Picks are found by a histogram of the ratio;
only the bucket that holds the last pick is ranked, so no class is gathered into one task.

Random numbers come from md5 of seed and doc_id, so reruns agree and SQL can repeat them.

Defined cases: a null text has size 0, and documents of size 0 are taken 0 words; null is a
source of its own, last in order; repeated rows of one doc_id share their random number and
are ordered by size; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from bandsample.llm.common import Staged, maybe_broadcast, parquet

SEED = "mix-1"
WEIGHTS = (5, 2, 1)
CAP = 3
CLASSES_PER_DOUBLING = 8
BUCKETS = 1024
#: Sources that one window may order.
ONE_TASK = 100_000
#: Inclusions that a class's number of picks would push to 1 stay this far below, ranked first.
MOST_INCLUSION = 0.999999


def word_count(text: Column) -> Column:
    """Number of runs of bytes other than 0x20 and 0x09-0x0D; null: 0."""
    spaced = F.translate(text, "\t\n\x0b\x0c\r", "     ")
    return F.coalesce(F.size(F.array_remove(F.split(spaced, " "), "")), F.lit(0)).cast("long")


def uniform(*parts: Column | str) -> Column:
    """A number in (0, 1) from md5 of the seed and the parts, the same in any SQL engine."""
    digest = F.md5(F.concat_ws("|", F.lit(SEED), *[F.col(p).cast("string") if isinstance(p, str) else p for p in parts]).cast("binary"))
    return (F.conv(F.substring(digest, 1, 13), 16, 10).cast("long") + F.lit(0.5)) / F.lit(float(1 << 52))


def sums_before(df: DataFrame, order: list[str | Column], columns: list[str], rows: int) -> DataFrame:
    """Adds `before_<column>`, the sum of the rows that come before in the order.

    Up to ONE_TASK rows in one window; beyond, ranges of rows are summed on their own and shifted
    by the sums of the ranges before, one row per range.
    """
    past = lambda w: w.rowsBetween(Window.unboundedPreceding, -1)
    if rows <= ONE_TASK:
        return df.withColumns({f"before_{c}": F.coalesce(F.sum(c).over(past(Window.orderBy(*order))), F.lit(0)) for c in columns})
    dealt = Staged(df.repartitionByRange(*order).withColumn("_range", F.spark_partition_id()), "ranges").df
    whole = dealt.groupBy("_range").agg(*[F.sum(c).alias(c) for c in columns])
    starts = whole.select("_range", *[F.coalesce(F.sum(c).over(past(Window.orderBy("_range"))), F.lit(0)).alias(f"_start_{c}") for c in columns])
    inside = past(Window.partitionBy("_range").orderBy(*order))
    placed = dealt.join(F.broadcast(starts), "_range")
    placed = placed.withColumns({f"before_{c}": F.coalesce(F.sum(c).over(inside), F.lit(0)) + F.col(f"_start_{c}") for c in columns})
    return placed.drop("_range", *[f"_start_{c}" for c in columns])


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, cap: int = CAP) -> DataFrame:
    """skey, source, source_size, target: targets share all words by weight under the cap.

    Sources are taken by rising cap / weight; those whose cap lies under the level that the
    remaining words would reach are capped, the others share what is left by weight. Works on
    one row per source.
    """
    s = Staged(sizes.groupBy("skey").agg(F.min("source").alias("source"), F.sum("size").alias("source_size")), "sources").df
    rows = s.count()
    s = sums_before(s.withColumn("one", F.lit(1)), [F.col("source").isNull(), "source"], ["one"], rows)
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.col("before_one") % len(weights) + 1).cast("int"))
    s = s.withColumn("w", weight).withColumn("room", F.col("source_size") * cap).withColumn("ratio", F.col("room") / F.col("w"))
    s = sums_before(s, ["ratio", "skey"], ["room", "w"], rows)
    s = s.crossJoin(F.broadcast(s.agg(F.sum("source_size").alias("total"), F.sum("w").alias("all_w"))))
    level = (F.col("total") - F.col("before_room")) / (F.col("all_w") - F.col("before_w"))
    s = Staged(s.withColumn("capped", F.col("ratio") <= level), "capped").df
    full = s.agg(F.coalesce(F.sum(F.when(F.col("capped"), F.col("room"))), F.lit(0)).alias("full"), F.sum(F.when(~F.col("capped"), F.col("w"))).alias("free"))
    share = (F.col("total") - F.col("full")).cast("double") * F.col("w") / F.col("free")
    target = F.when(F.col("capped"), F.col("room").cast("double")).otherwise(share)
    return s.crossJoin(F.broadcast(full)).select("skey", "source", "source_size", target.alias("target"))


def size_classes(sizes: DataFrame) -> DataFrame:
    """skey, class, docs, words, squares, top: documents, words, squared words and largest size of every class."""
    by_size = sizes.filter("size > 0").groupBy("skey", "class", "size").agg(F.count("*").alias("docs"))
    n, size = F.col("docs").cast("decimal(20,0)"), F.col("size").cast("decimal(9,0)")
    return by_size.groupBy("skey", "class").agg(
        F.sum("docs").alias("docs"), F.sum(F.col("docs") * F.col("size")).cast("double").alias("words"), F.sum(n * size * size).cast("double").alias("squares"), F.max("size").alias("top")
    )


def with_inclusion(classes: DataFrame, goal: DataFrame) -> DataFrame:
    """Adds `c`, inclusion per word, of the class's source; null in classes that are taken whole.

    The largest classes are taken whole until the words still wanted, over the squares of what
    is left, give inclusions below 1. Runs over one row per class.
    """
    down = Window.partitionBy("skey").orderBy(F.col("class").desc())
    above = F.coalesce(F.sum("words").over(down.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    below = F.sum("squares").over(down.rowsBetween(Window.currentRow, Window.unboundedFollowing))
    every = Window.partitionBy("skey")
    out = classes.join(goal.select("skey", (F.col("part") * F.col("source_size")).alias("wanted")), "skey")
    out = out.withColumn("own_c", F.greatest(F.col("wanted") - above, F.lit(0.0)) / below)
    first = F.max(F.when(F.col("own_c") * F.col("top") < 1, F.col("class"))).over(every)
    out = out.withColumn("first", first).withColumn("c", F.max(F.when(F.col("class") == F.col("first"), F.col("own_c"))).over(every))
    return out.withColumn("c", F.when(F.col("class") <= F.col("first"), F.col("c"))).drop("own_c", "first", "wanted", "top")


def picks(classes: DataFrame) -> DataFrame:
    """skey, class, docs, words, n: the number of picks n of every class of `with_inclusion`.

    A fold over a source's classes from the largest down (at most some hundred, whatever the
    number of documents): each is due its expected words plus what the larger ones left open.
    A pick of a class has squares / words words on average, as picks are in proportion to size.
    """
    item = F.struct(-F.col("class").alias("order"), "class", "docs", "words", "squares", "c", uniform("skey", "class").alias("v"))
    listed = classes.groupBy("skey").agg(F.sort_array(F.collect_list(item)).alias("items"))
    due = "(if(x.c is null, x.words, x.c * x.squares) + a.carry)"
    n = f"cast(least(greatest(floor({due} / (x.squares / x.words) + x.v), 0), x.docs) as bigint)"
    fold = f"""reduce(items,
        named_struct('carry', cast(0 as double), 'out', cast(array() as array<struct<class:bigint,docs:bigint,words:double,n:bigint>>)),
        (a, x) -> named_struct(
            'carry', {due} - if({n} = x.docs, x.words, {n} * (x.squares / x.words)),
            'out', concat(a.out, array(named_struct('class', x.class, 'docs', x.docs, 'words', x.words, 'n', {n})))),
        a -> a.out)"""
    return listed.select("skey", F.explode(F.expr(fold)).alias("c")).select("skey", "c.class", "c.docs", "c.words", "c.n")


def pareto_ratio(u: Column, inclusion: Column) -> Column:
    """Random odds over inclusion odds, as q / (1 + q) so that it lies between 0 and 1."""
    q = (u / (1 - u)) / (inclusion / (1 - inclusion))
    return q / (1 + q)


def pareto_select(units: DataFrame, strata: list[str], ratio: str, n: str, ties: list[str]) -> DataFrame:
    """Adds `picked`: whether a row is among the `n` smallest of `ratio` in its stratum.

    `n` is a column that is constant in a stratum. The ratio's histogram tells which bucket
    holds the n-th; rows of lower buckets are in, of higher ones out, and only that bucket's
    rows are ranked.
    """
    bucket = F.least(F.floor(F.col(ratio) * BUCKETS), F.lit(BUCKETS - 1)).cast("int")
    units = units.withColumn("_bucket", bucket)
    counts = units.groupBy(*strata, "_bucket").agg(F.count("*").alias("_rows"), F.min(n).alias("_n"))
    upto = F.sum("_rows").over(Window.partitionBy(*strata).orderBy("_bucket"))
    # a stratum of fewer rows than n is picked whole
    counts = counts.withColumn("_n", F.least("_n", F.sum("_rows").over(Window.partitionBy(*strata))))
    edge = counts.withColumn("_upto", upto).filter((F.col("_upto") >= F.col("_n")) & (F.col("_upto") - F.col("_rows") < F.col("_n")))
    edge = edge.select(*strata, F.col("_bucket").alias("_edge"), (F.col("_n") - F.col("_upto") + F.col("_rows")).alias("_need"))
    edge = Staged(edge, "edges").df
    placed = units.join(maybe_broadcast(edge, edge.count(), 64), strata, "left")
    on_edge = F.coalesce(F.col("_bucket") == F.col("_edge"), F.lit(False))
    rank = F.row_number().over(Window.partitionBy(*strata, "_bucket").orderBy(ratio, *ties))
    ranked = placed.filter(on_edge).withColumn("picked", rank <= F.col("_need"))
    clear = placed.filter(~on_edge).withColumn("picked", F.coalesce(F.col("_bucket") < F.col("_edge"), F.lit(False)))
    return clear.unionByName(ranked).drop("_bucket", "_edge", "_need")


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, cap: int = CAP) -> DataFrame:
    """doc_id, source, row_key, size, source_size, target, copies, taken for every row of `docs`."""
    skey = F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("n"))
    size_class = F.when(F.col("size") > 0, F.floor(F.log2(F.col("size").cast("double")) * CLASSES_PER_DOUBLING + F.lit(1e-9)))
    sizes = Staged(docs.select("doc_id", "source", word_count(docs["text"]).alias("size"), F.xxhash64("doc_id", "text").alias("row_key")), "sizes").df
    sizes = sizes.withColumn("skey", skey).withColumn("class", size_class)
    goal = targets(sizes, weights, cap)
    rate = F.coalesce(F.col("target") / F.nullif(F.col("source_size"), F.lit(0)), F.lit(0.0))
    whole = F.floor(rate + F.lit(1e-9)).cast("long")
    goal = goal.select("skey", "source_size", "target", whole.alias("whole"), F.greatest(rate - whole, F.lit(0.0)).alias("part"))
    goal = Staged(goal, "goal").df
    classes = Staged(with_inclusion(size_classes(sizes), goal), "classes").df
    chosen = Staged(picks(classes), "picks").df
    units = sizes.filter("size > 0").join(maybe_broadcast(chosen, chosen.count(), 64), ["skey", "class"]).withColumn("u", uniform("doc_id"))
    sure = (F.col("n") == 0) | (F.col("n") == F.col("docs"))
    inclusion = F.least(F.col("n") * F.col("size") / F.col("words"), F.lit(MOST_INCLUSION))
    open_units = units.filter(~sure).withColumn("ratio", pareto_ratio(F.col("u"), inclusion))
    picked = pareto_select(open_units, ["skey", "class"], "ratio", "n", ["size", "doc_id"])
    columns = ["doc_id", "source", "row_key", "skey", "size", "picked"]
    every = (
        picked.select(*columns)
        .unionByName(units.filter(sure).withColumn("picked", F.col("n") > 0).select(*columns))
        .unionByName(sizes.filter("size = 0").withColumn("picked", F.lit(False)).select(*columns))
    )
    copies = (F.col("whole") + F.col("picked").cast("long")).alias("copies")
    return every.join(goal, "skey").select(
        "doc_id",
        "source",
        "row_key",
        "size",
        "source_size",
        "target",
        F.when(F.col("size") > 0, copies).otherwise(F.lit(0)).cast("long").alias("copies"),
    ).withColumn(
        "taken",
        F.col("copies") * F.col("size"),
    )


def mixed(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, cap: int = CAP) -> DataFrame:
    """The mix itself: every row of `docs` as often as it is taken, all columns as they are.

    Rows equal in doc_id and text are interchangeable and take their copies together.
    """
    copies = mix(docs, weights, cap).groupBy("row_key").agg(F.sum("copies").alias("_copies"), F.count("*").alias("_rows")).filter("_copies > 0")
    copies = Staged(copies, "copies").df
    counted = maybe_broadcast(copies, copies.count(), 40)
    whole = docs.select(F.xxhash64("doc_id", "text").alias("row_key"), F.struct(*[docs[c] for c in docs.columns]).alias("row"))
    rows = whole.join(counted, "row_key")
    alike = rows.filter("_rows > 1").dropDuplicates(["row_key"])
    out = rows.filter("_rows = 1").unionByName(alike)
    return out.select("row", F.explode(F.sequence(F.lit(1), F.col("_copies")))).select("row.*")


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(parquet(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def oracle(documents: str = "documents") -> str:
    """DuckDB SQL of op8: targets by rising cap, class picks by recursion, full ranks."""
    u = lambda *parts: "(('0x' || substr(md5(concat_ws('|', '" + SEED + "', " + ", ".join(parts) + ")), 1, 13))::BIGINT + 0.5::DOUBLE) / 4503599627370496::DOUBLE"
    return f"""
WITH RECURSIVE d AS (
  SELECT doc_id, source, coalesce('s' || source, 'n') AS skey,
         len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS size
  FROM {documents}),
dc AS (SELECT *, CASE WHEN size > 0 THEN floor(log2(size::DOUBLE) * {CLASSES_PER_DOUBLING} + 1e-9)::BIGINT END AS class FROM d),
s0 AS (SELECT skey, min(source) AS source, sum(size)::BIGINT AS source_size FROM d GROUP BY skey),
s1 AS (SELECT *, ([{", ".join(map(str, WEIGHTS))}])[((row_number() OVER (ORDER BY source IS NULL, source) - 1) % {len(WEIGHTS)} + 1)::INT] AS w FROM s0),
s2 AS (SELECT *, source_size * {CAP} AS room, (source_size * {CAP})::DOUBLE / w AS ratio,
              sum(source_size) OVER () AS total, sum(w) OVER () AS all_w FROM s1),
s3 AS (SELECT *, (total - coalesce(sum(room) OVER b, 0))::DOUBLE / (all_w - coalesce(sum(w) OVER b, 0))::DOUBLE AS level
       FROM s2 WINDOW b AS (ORDER BY ratio, skey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
s4 AS (SELECT *, (total - coalesce(sum(CASE WHEN ratio <= level THEN room END) OVER (), 0))::DOUBLE AS remaining,
              sum(CASE WHEN ratio > level THEN w END) OVER () AS free FROM s3),
s5 AS (SELECT skey, source_size, CASE WHEN ratio <= level THEN room::DOUBLE ELSE remaining * w / free END AS target FROM s4),
s6 AS (SELECT *, coalesce(target / nullif(source_size, 0), 0.0::DOUBLE) AS rate FROM s5),
goal AS (SELECT skey, source_size, target, floor(rate + 1e-9)::BIGINT AS whole, greatest(rate - floor(rate + 1e-9), 0.0::DOUBLE) AS part FROM s6),
c0 AS (SELECT skey, class, count(*) AS docs, sum(size)::DOUBLE AS words, sum(size::HUGEINT * size)::DOUBLE AS squares, max(size) AS top
       FROM dc WHERE size > 0 GROUP BY skey, class),
c1 AS (SELECT c0.*, greatest(part * source_size - coalesce(sum(words) OVER (down ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0), 0)
              / sum(squares) OVER (down ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS own_c
       FROM c0 JOIN goal USING (skey) WINDOW down AS (PARTITION BY skey ORDER BY class DESC)),
c2 AS (SELECT *, max(CASE WHEN own_c * top < 1 THEN class END) OVER (PARTITION BY skey) AS first FROM c1),
c3 AS (SELECT *, CASE WHEN class <= first THEN max(CASE WHEN class = first THEN own_c END) OVER (PARTITION BY skey) END AS c FROM c2),
c AS (SELECT *, CASE WHEN c IS NULL THEN words ELSE c * squares END AS expected, {u("skey", "class::VARCHAR")} AS v,
             row_number() OVER (PARTITION BY skey ORDER BY class DESC) AS k FROM c3),
fold AS (
  SELECT skey, 0::BIGINT AS k, 0::BIGINT AS class, 0::DOUBLE AS words, 0::BIGINT AS n, 0::DOUBLE AS carry FROM goal
  UNION ALL
  SELECT skey, k, class, words, n, due - CASE WHEN n = docs THEN words ELSE n * (squares / words) END
  FROM (SELECT c.*, c.expected + f.carry AS due,
               least(greatest(floor((c.expected + f.carry) / (c.squares / c.words) + c.v)::BIGINT, 0), c.docs) AS n
        FROM fold f JOIN c ON c.skey = f.skey AND c.k = f.k + 1)),
o AS (SELECT dc.*, f.n, {u("doc_id::VARCHAR")} AS u, least(f.n * dc.size / f.words, {MOST_INCLUSION}::DOUBLE) AS inclusion
      FROM dc LEFT JOIN fold f ON f.skey = dc.skey AND f.class = dc.class AND f.k > 0),
q AS (SELECT *, CASE WHEN n > 0 THEN (u / (1 - u)) / (inclusion / (1 - inclusion)) END AS q FROM o),
r AS (SELECT *, row_number() OVER (PARTITION BY skey, class ORDER BY q / (1 + q), size, doc_id) AS rk FROM q)
SELECT doc_id, size, source_size, target,
       (CASE WHEN size > 0 THEN whole + (rk <= n)::BIGINT ELSE 0 END * size)::BIGINT AS taken
FROM r JOIN goal USING (skey)"""
