"""Temperature mixing of sources, in DataFrame and SQL functions alone.

A source with a share p of all tokens gets the weight p**a / sum(p**a). The exponent a in [0, 1] is bisected: the largest whose
weights reach the target entropy (a fraction of the logarithm of the number of sources), but not below the smallest that keeps
every repetition within the limit. No document is lost: the budget is the least that gives each source one full pass, so a source is passed
(largest p / p)**(1 - a) times. Whole passes repeat all its documents; the rest of the budget takes a prefix of a hash permutation.
All passes are then dealt over blocks of a token budget, each block holding the same share of every source, in an order of its own.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pathfold.llm.common import cut, drop_path, table

TARGET_ENTROPY, MAX_REPEATS, BLOCK_TOKENS, STEPS, SEED = 0.999, 2.0, 1 << 20, 50, "mix"
ROWS_PER_BUCKET, BROADCAST_SOURCES = 20_000, 100_000


def token_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"\S+")), F.lit(0)).cast("long")


def permutation_key(copy: Column | int = 0) -> Column:
    return F.md5(F.concat_ws("-", F.lit(SEED), (copy if isinstance(copy, Column) else F.lit(copy)).cast("string"), F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))))


def _bisect(low_when: str) -> str:
    """SQL of STEPS halvings of [0, 1]; the lower end moves up while the condition on `mid` holds."""
    return f"""aggregate(sequence(1, {STEPS}), named_struct('lo', 0D, 'hi', 1D), (s, i) ->
        transform(array((s.lo + s.hi) / 2), mid -> if({low_when}, named_struct('lo', mid, 'hi', s.hi), named_struct('lo', s.lo, 'hi', mid)))[0])"""


def mixing_plan(sizes: DataFrame, target_entropy: float = TARGET_ENTROPY, max_repeats: float = MAX_REPEATS) -> DataFrame:
    """From (source, tokens) the plan per source: weight, exponent, passes (at least 1), whole passes and the quota of the last one.

    Sources without tokens have weight 0 and are passed once. One source has weight 1. The shares of all sources meet in one
    row, 16 bytes a source.
    """
    shares = sizes.where("tokens > 0").agg(F.sort_array(F.collect_list(F.col("tokens").cast("double"))).alias("t"))
    shares = shares.select(F.expr("transform(t, x -> x / aggregate(t, 0D, (a, y) -> a + y))").alias("p"))
    z = "aggregate(p, 0D, (a, x) -> a + pow(x, mid))"
    entropy = f"(ln({z}) - mid * aggregate(p, 0D, (a, x) -> a + pow(x, mid) * ln(x)) / {z})"
    plain = "(- aggregate(p, 0D, (a, x) -> a + x * ln(x)))"
    goal = f"({target_entropy}D * ln(size(p)))"
    fitted = shares.select(
        "p",
        F.expr(f"if({plain} >= {goal}, 1D, {_bisect(f'{entropy} >= {goal}')}.lo)").alias("by_entropy"),
        F.expr(f"if(p[size(p) - 1] / p[0] <= {max_repeats}D, 0D, {_bisect(f'pow(p[size(p) - 1] / p[0], 1 - mid) > {max_repeats}D')}.hi)").alias("by_repeats"),
    ).where(F.size("p") > 0)
    fitted = fitted.select("p", F.round(F.greatest("by_entropy", "by_repeats"), 6).alias("exponent"))
    fitted = fitted.select("exponent", F.expr("p[size(p) - 1]").alias("top"), F.expr("aggregate(p, 0D, (a, x) -> a + pow(x, exponent))").alias("scale"), F.expr("aggregate(p, 0D, (a, x) -> a + 1)").alias("k"))
    total = sizes.agg(F.sum("tokens").alias("total"))
    plan = sizes.join(F.broadcast(total.crossJoin(fitted)), F.lit(True), "left")
    share = F.col("tokens") / F.col("total")
    plan = plan.withColumn("weight", F.when(F.col("tokens") > 0, F.round(F.pow(share, F.col("exponent")) / F.col("scale"), 6)).otherwise(0.0))
    plan = plan.withColumn("passes", F.when(F.col("tokens") > 0, F.round(F.pow(F.col("top") / share, 1 - F.col("exponent")), 6)).otherwise(1.0))
    plan = plan.withColumn("whole", F.floor("passes").cast("long")).withColumn("quota", F.floor((F.col("passes") - F.col("whole")) * F.col("tokens") + 1e-6).cast("long"))
    return plan.select("source", "tokens", "exponent", "weight", "passes", "whole", "quota")


def _cutoffs(keyed: DataFrame, plan: DataFrame, digits: int) -> DataFrame:
    """Per source the largest key whose prefix of the permutation fits the quota. Only the bucket in which the quota ends is sorted."""
    sums = keyed.groupBy("source", F.substring("key", 1, digits).alias("bucket")).agg(F.sum("n_tokens").alias("own"))
    over = Window.partitionBy("source").orderBy("bucket")
    sums = sums.withColumn("upto", F.sum("own").over(over)).join(plan.select("source", "quota"), "source")
    ends = sums.where("upto > quota").groupBy("source").agg(F.min(F.struct("bucket", (F.col("upto") - F.col("own")).alias("before"), "quota")).alias("e")).select("source", "e.*")
    inside = keyed.withColumn("bucket", F.substring("key", 1, digits)).join(ends, ["source", "bucket"])
    within = Window.partitionBy("source", "bucket").orderBy("key")
    inside = inside.withColumn("cum", F.col("before") + F.sum("n_tokens").over(within)).where("cum <= quota").groupBy("source").agg(F.max("key").alias("inner_key"))
    whole = ends.select("source", F.col("bucket").alias("edge"))
    return plan.join(whole, "source", "left").join(inside, "source", "left").select("source", "whole", F.when(F.col("quota") <= 0, F.lit("")).otherwise(F.coalesce("inner_key", "edge", F.lit("g"))).alias("cutoff"))


def _digits(rows: int) -> int:
    return max(1, min(6, math.ceil(math.log(max(rows, 1) / ROWS_PER_BUCKET, 16)))) if rows > ROWS_PER_BUCKET else 1


def with_copies(docs: DataFrame, target_entropy: float = TARGET_ENTROPY, max_repeats: float = MAX_REPEATS) -> tuple[DataFrame, DataFrame]:
    """docs with the number of `_copies` of every row, and the plan per source. A null source counts as the empty name.

    The decision on a row needs only its key and one small row of its source, so texts stay where they are. Rows of one doc_id are decided alike.
    """
    keyed = docs.select(F.coalesce("source", F.lit("")).alias("source"), permutation_key().alias("key"), token_count(F.col("text")).alias("n_tokens"))
    keyed, path = cut(keyed, "mixing-keys")
    sizes = keyed.groupBy("source").agg(F.sum("n_tokens").alias("tokens"), F.count("*").alias("documents"))
    plan, _ = cut(mixing_plan(sizes, target_entropy, max_repeats), "mixing-plan")
    limits, _ = cut(_cutoffs(keyed, plan, _digits(keyed.count())), "mixing-cutoffs")
    drop_path(docs.sparkSession, path)
    limits = limits.select(F.col("source").alias("_source"), F.col("whole").alias("_whole"), F.col("cutoff").alias("_cutoff"))
    if limits.count() <= BROADCAST_SOURCES:
        limits = F.broadcast(limits)
    out = docs.join(limits, F.coalesce(docs["source"], F.lit("")) == limits["_source"]).withColumn("_copies", (F.col("_whole") + F.when(permutation_key() <= F.col("_cutoff"), 1).otherwise(0)).cast("int"))
    return out.select(*docs.columns, "_copies"), plan


def mixed_order(docs: DataFrame, block_tokens: int = BLOCK_TOKENS, **options) -> DataFrame:
    """One row per emitted copy: doc_id, source, copy (from 0), n_tokens, block_id and position in the block (from 0).

    Streams of a source are cut at equal token counts, one part per block. Sums run over hash buckets first, so no source is one group.
    """
    counted, _ = with_copies(docs, **options)
    narrow = counted.select("doc_id", F.coalesce("source", F.lit("")).alias("source"), token_count(F.col("text")).alias("n_tokens"), F.explode(F.sequence(F.lit(0), F.col("_copies") - 1)).alias("copy"))
    emitted, _ = cut(narrow.withColumn("key", permutation_key(F.col("copy"))), "mixed-copies")
    digits = _digits(emitted.count())
    emitted = emitted.withColumn("bucket", F.substring("key", 1, digits))
    sums = emitted.groupBy("source", "copy", "bucket").agg(F.sum("n_tokens").alias("own"))
    stream = Window.partitionBy("source").orderBy("copy", "bucket")
    sums = sums.withColumn("before", F.sum("own").over(stream) - F.col("own")).withColumn("of_source", F.sum("own").over(Window.partitionBy("source"))).drop("own")
    blocks = emitted.agg(F.greatest(F.lit(1), F.ceil(F.coalesce(F.sum("n_tokens"), F.lit(0)) / block_tokens)).cast("long").alias("blocks"))
    placed = emitted.join(sums, ["source", "copy", "bucket"])
    within = Window.partitionBy("source", "copy", "bucket").orderBy("key").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    placed = placed.withColumn("upto", F.col("before") + F.sum("n_tokens").over(within) - F.col("n_tokens"))
    placed = placed.crossJoin(F.broadcast(blocks)).withColumn("block_id", F.least(F.col("blocks") - 1, F.expr("coalesce((upto * blocks) div nullif(of_source, 0), 0)")).cast("long"))
    order = Window.partitionBy("block_id").orderBy("key", "n_tokens")
    return placed.select("doc_id", "source", "copy", "n_tokens", "block_id", (F.row_number().over(order) - 1).cast("long").alias("position"))


def op7_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixed_order(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))


def repeat_by_weight(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: every document once per pass of its source, all columns kept; none is lost."""
    counted, _ = with_copies(docs)
    return counted.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_copies")))).select(*docs.columns)


ORACLE_SQL = f"""
WITH RECURSIVE d AS (
  SELECT doc_id, coalesce(source, '') AS source, coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0)::BIGINT AS n_tokens,
         coalesce(doc_id::VARCHAR, 'null') AS name FROM documents),
s AS (SELECT source, sum(n_tokens)::BIGINT AS tokens FROM d GROUP BY source),
p AS (SELECT list(share ORDER BY share) AS p FROM (SELECT tokens / sum(tokens) OVER () AS share FROM s WHERE tokens > 0)),
h AS (
  SELECT 0 AS i, 0::DOUBLE AS lo, 1::DOUBLE AS hi, 0::DOUBLE AS rlo, 1::DOUBLE AS rhi
  UNION ALL
  SELECT i + 1,
    CASE WHEN ent >= {TARGET_ENTROPY} * ln(k) THEN mid ELSE lo END, CASE WHEN ent >= {TARGET_ENTROPY} * ln(k) THEN hi ELSE mid END,
    CASE WHEN pow(top, 1 - rmid) > {MAX_REPEATS} THEN rmid ELSE rlo END, CASE WHEN pow(top, 1 - rmid) > {MAX_REPEATS} THEN rhi ELSE rmid END
  FROM (SELECT h.*, (lo + hi) / 2 AS mid, (rlo + rhi) / 2 AS rmid, len(p) AS k, p[len(p)] / p[1] AS top,
          ln(list_sum(list_transform(p, lambda x: pow(x, (lo + hi) / 2)))) - (lo + hi) / 2 * list_sum(list_transform(p, lambda x: pow(x, (lo + hi) / 2) * ln(x))) / list_sum(list_transform(p, lambda x: pow(x, (lo + hi) / 2))) AS ent
        FROM h, p WHERE i < {STEPS})),
a AS (
  SELECT round(greatest(CASE WHEN -list_sum(list_transform(p, lambda x: x * ln(x))) >= {TARGET_ENTROPY} * ln(len(p)) THEN 1 ELSE lo END,
                        CASE WHEN p[len(p)] / p[1] <= {MAX_REPEATS} THEN 0 ELSE rhi END), 6) AS exponent, p[len(p)] AS top
  FROM h, p WHERE i = {STEPS}),
w AS (SELECT source, tokens, CASE WHEN tokens > 0 THEN round(pow(top / (tokens / (SELECT sum(tokens) FROM s)), 1 - exponent), 6) ELSE 1 END AS passes FROM s LEFT JOIN a ON true),
q AS (SELECT source, tokens, floor(passes)::BIGINT AS whole, floor((passes - floor(passes)) * tokens + 1e-6)::BIGINT AS quota FROM w),
c AS (
  SELECT d.*, whole + CASE WHEN sum(n_tokens) OVER (PARTITION BY d.source ORDER BY md5('{SEED}-0-' || name)) <= quota THEN 1 ELSE 0 END AS copies FROM d JOIN q USING (source)),
e AS (SELECT doc_id, source, n_tokens, copy, md5('{SEED}-' || copy || '-' || name) AS key FROM (SELECT *, unnest(range(copies)) AS copy FROM c)),
b AS (
  SELECT *, sum(n_tokens) OVER (PARTITION BY source ORDER BY copy, key) - n_tokens AS upto, sum(n_tokens) OVER (PARTITION BY source) AS of_source,
         greatest(1, ceil(sum(n_tokens) OVER () / {BLOCK_TOKENS}))::BIGINT AS blocks FROM e),
l AS (SELECT *, least(blocks - 1, coalesce(upto * blocks // nullif(of_source, 0), 0))::BIGINT AS block_id FROM b)
SELECT doc_id, source, copy::INTEGER AS copy, n_tokens, block_id, (row_number() OVER (PARTITION BY block_id ORDER BY key, n_tokens) - 1)::BIGINT AS position FROM l
"""
