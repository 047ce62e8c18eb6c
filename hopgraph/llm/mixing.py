"""Mixing sources by temperature.

A source's weight is its share of all tokens to the power `a`, normalised. `a` = 1 is the natural mixture and 0
the uniform one. `a` is found by halving: the value at which the entropy of the weights meets a target, or the
one at which the most repeated source meets a repetition limit; of both the larger one, so that a tiny source isn't
repeated without bound for the sake of entropy. The budget is the least number of tokens at
which no source falls short of one pass (or a given number), so each source's own budget is its weight's part of it.

Realisation: a source's documents stand in an order by hash, anew for each pass, and take their budget from the
front, whole documents. The stream is cut into blocks; each block takes its part of each source's budget and
permutes what it got by another hash, so that every stretch of the stream has the target mixture. A document belongs
to the passes and the block in which its first token falls.

Tokens are runs of characters other than white space. A source's order needs sums over all earlier documents: they
are taken within ranges of the hash and over the ranges' totals, so a source with a third of all rows is spread
over as many tasks as its rows need.

Defined cases: a null source is a source of its own; a null or empty text counts one token, so that its row has a
place; rows of one id and text stand next to each other, in either order; a text of any length is one whole document,
which may exceed its source's budget by its end; an empty table gives no row; one source has weight 1. The list of
sources is taken as a setting: it is held in one row and sent to every task. Extra columns pass through `realise`
unchanged, but for those named like an output, whose place the output takes.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from hopgraph.session import stage

#: Weights are integers of this many parts, so that budgets are exact.
PARTS = 1_000_000_000
HALVINGS = 50


def n_tokens(text: Column) -> Column:
    return F.greatest(F.regexp_count(F.coalesce(text, F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")), F.lit(1)).cast("long")


def _weights(shares: Column, a: Column) -> Column:
    powers = F.transform(shares, lambda p: F.pow(p, a))
    total = F.aggregate(powers, F.lit(0.0), lambda s, x: s + x)
    return F.transform(powers, lambda x: x / total)


def _entropy(weights: Column) -> Column:
    return F.aggregate(weights, F.lit(0.0), lambda s, x: s - F.when(x > 0, x * F.ln(x)).otherwise(0.0))


def temperature(totals: DataFrame, entropy: float | None = None, repetition: float | None = None) -> DataFrame:
    """(source, tokens, weight_parts, exponent) for totals (source, tokens), solved in one row.

    `entropy` is a part, 0 to 1, of the way from the natural entropy to that of equal weights; `repetition` is the
    most passes over a source when the least repeated one has a single pass. With both, both hold: the entropy is met
    as far as the limit lets it.
    """
    if entropy is None and repetition is None:
        raise ValueError("give a target entropy or a repetition limit")
    packed = totals.groupBy().agg(F.array_sort(F.collect_list(F.struct("source", "tokens"))).alias("rows"))  # one entry a source
    total = F.aggregate("rows", F.lit(0).cast("long"), lambda s, r: s + r["tokens"])
    ready = packed.withColumn("total", total).withColumn("shares", F.transform("rows", lambda r: r["tokens"].cast("double") / F.col("total")))
    natural = _entropy(F.col("shares"))
    even = F.ln(F.size("shares").cast("double"))

    def flatter(a: Column) -> Column:
        """Whether the mixture at `a` is flatter than the target, so that `a` must grow."""
        weights = _weights(F.col("shares"), a)
        beyond = F.lit(False)
        if entropy is not None:
            beyond = beyond | (_entropy(weights) > natural + F.lit(entropy) * (even - natural))
        if repetition is not None:
            passes = F.zip_with(weights, F.col("shares"), lambda w, p: w / p)
            beyond = beyond | (F.array_max(passes) / F.array_min(passes) > F.lit(float(repetition)))
        return beyond

    def halve(state: Column, _k: Column) -> Column:
        middle = (state["low"] + state["high"]) / 2
        grow = flatter(middle)
        return F.struct(F.when(grow, middle).otherwise(state["low"]).alias("low"), F.when(grow, state["high"]).otherwise(middle).alias("high"))

    start = F.struct(F.lit(0.0).alias("low"), F.lit(1.0).alias("high"))
    solved = ready.withColumn("a", F.aggregate(F.sequence(F.lit(1), F.lit(HALVINGS)), start, halve)["high"])
    mixed = solved.withColumn("weights", _weights(F.col("shares"), F.round("a", 9)))
    each = mixed.where(F.size("rows") > 0).select(F.explode(F.zip_with("rows", "weights", lambda r, w: F.struct(r["source"].alias("source"), r["tokens"].alias("tokens"), F.round(w * PARTS).cast("long").alias("parts")))).alias("r"), F.round("a", 9).alias("exponent"))
    return each.select("r.source", "r.tokens", F.col("r.parts").alias("weight_parts"), "exponent")


def plan(totals: DataFrame, passes: float = 1.0, block_tokens: int = 1_000_000, **target: float) -> DataFrame:
    """One row a source: source, tokens, weight_parts, exponent, budget (tokens), n_blocks."""
    mixed = temperature(totals, **target)
    whole = mixed.groupBy().agg(F.max(F.ceil(F.col("tokens").cast("decimal(38,0)") * F.lit(round(passes * 1000)) * F.lit(PARTS // 1000) / F.greatest("weight_parts", F.lit(1))).cast("long")).alias("all_tokens"))
    budget = F.expr(f"cast(weight_parts as decimal(19,0)) * cast(all_tokens as decimal(18,0)) div {PARTS}")
    joined = mixed.join(F.broadcast(whole))  # one row
    return joined.select("source", "tokens", "weight_parts", "exponent", budget.alias("budget"), F.greatest(F.floor(F.col("all_tokens") / block_tokens), F.lit(1)).cast("long").alias("n_blocks"))


def _order(seed: str, *parts: Column) -> Column:
    return F.md5(F.concat_ws("/", F.lit(seed), *(F.coalesce(p.cast("string"), F.lit("")) for p in parts)))


#: Ranges up to which their sums are sent to every executor; beyond, documents are brought to them.
BROADCAST_RANGES = 500_000
#: What `realise` adds to a document's columns.
ADDED = ("mix_tokens", "mix_pass", "mix_block", "mix_order")


def realise(docs: DataFrame, doc_id: str = "doc_id", source: str = "source", text: str = "text", seed: str = "mix", passes: float = 1.0, block_tokens: int = 1_000_000, rows_per_range: int = 5_000, **target: float) -> DataFrame:
    """`docs`, a row for each time a document is taken, with mix_tokens, mix_pass, mix_block and mix_order.

    mix_order is the hash by which a block's rows stand; equal hashes go by id.
    """
    keep = [c for c in docs.columns if c not in ADDED]
    own = docs.select(*(docs[c].alias(str(i)) for i, c in enumerate(keep)), docs[doc_id].alias("__i"), docs[source].alias("__g"), docs[text].alias("__t"), n_tokens(docs[text]).alias("mix_tokens"))
    light = own.select(F.col("__g").alias("source"), "mix_tokens")
    totals = light.groupBy("source").agg(F.sum("mix_tokens").alias("tokens"), F.count("*").alias("n"))
    planned = plan(totals.select("source", "tokens"), passes, block_tokens, **target)
    ranges = totals.select(F.col("source").alias("s"), F.greatest(F.ceil(F.col("n") / rows_per_range), F.lit(1)).cast("int").alias("n_ranges"))
    sources = planned.join(ranges, planned.source.eqNullSafe(ranges.s)).select(F.col("source").alias("__s"), F.col("tokens").alias("__total"), F.col("budget").alias("__budget"), F.col("n_blocks").alias("__blocks"), F.col("n_ranges").alias("__ranges"))
    # one row a source: a table of settings, as long as the list of sources
    joined = own.join(F.broadcast(sources), F.col("__g").eqNullSafe(F.col("__s")))
    most = F.greatest(F.ceil(F.col("__budget") / F.col("__total")).cast("int"), F.lit(1))
    taken = joined.withColumn("mix_pass", F.explode(F.sequence(F.lit(0), most - 1)))
    key = _order(seed, F.col("mix_pass"), F.col("__i"), F.md5(F.coalesce(F.col("__t"), F.lit(""))))
    keyed = taken.withColumn("__key", key).drop("__i", "__g", "__t")
    span = F.floor(F.conv(F.substring("__key", 1, 7), 16, 10).cast("long") * F.col("__ranges") / F.lit(1 << 28)).cast("int")
    placed = keyed.withColumn("__range", span)
    group = ["__s", "mix_pass", "__range"]
    sums = placed.groupBy(*group).agg(F.sum("mix_tokens").alias("here"))
    over = Window.partitionBy("__s").orderBy("mix_pass", "__range").rowsBetween(Window.unboundedPreceding, -1)
    before = sums.withColumn("__before", F.coalesce(F.sum("here").over(over), F.lit(0))).select(F.col("__s").alias("__bs"), F.col("mix_pass").alias("__bp"), F.col("__range").alias("__br"), "__before")
    before = stage(before, "mix-ranges")  # a row for some thousand documents
    before = F.broadcast(before) if before.count() <= BROADCAST_RANGES else before
    # whole documents are shuffled once, for the window, and stay there
    within = Window.partitionBy(*group).orderBy("__key").rowsBetween(Window.unboundedPreceding, -1)
    summed = placed.withColumn("__within", F.coalesce(F.sum("mix_tokens").over(within), F.lit(0)))
    same = F.col("__s").eqNullSafe(F.col("__bs")) & (F.col("mix_pass") == F.col("__bp")) & (F.col("__range") == F.col("__br"))
    begun = summed.join(before, same).withColumn("__at", F.col("__before") + F.col("__within")).where("__at < __budget")
    block = F.floor(F.col("__at").cast("decimal(38,0)") * F.col("__blocks") / F.col("__budget")).cast("long")
    done = begun.withColumn("mix_block", block).withColumn("mix_order", _order(seed + "/block", F.col("__key")))
    return done.select(*(F.col(str(i)).alias(c) for i, c in enumerate(keep)), *ADDED)


#: The production target: half of the way from the natural entropy to that of equal weights, but no source more than
#: eight times as often as another.
TARGET = {"entropy": 0.5, "repetition": 8.0}


def op9_temperature_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each document in each pass that takes it: doc_id, source, tokens, pass, block, position in the block."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "text")
    light = realise(docs, **TARGET).drop("text")
    position = F.row_number().over(Window.partitionBy("mix_block").orderBy("mix_order", "doc_id"))
    return light.select("doc_id", "source", F.col("mix_tokens").alias("tokens"), F.col("mix_pass").cast("long").alias("pass"), F.col("mix_block").alias("block"), position.cast("long").alias("position"))


def op9_plan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The plan of the production mixture, one row a source."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    totals = docs.groupBy("source").agg(F.sum(n_tokens(F.col("text"))).alias("tokens"))
    return plan(totals, **TARGET)


_PLAN_CTES = r"""
t AS (SELECT source, CAST(sum(tok) AS BIGINT) AS tokens FROM w GROUP BY source),
p AS (SELECT source, tokens, CAST(tokens AS DOUBLE) / (SELECT sum(tokens) FROM t) AS share FROM t),
g AS (SELECT -sum(share * ln(share)) AS h0, ln(CAST(count(*) AS DOUBLE)) AS h1 FROM p),
b(i, low, high) AS (
  SELECT 0, CAST(0 AS DOUBLE), CAST(1 AS DOUBLE)
  UNION ALL
  SELECT i + 1, CASE WHEN f THEN mid ELSE low END, CASE WHEN f THEN high ELSE mid END FROM (
    SELECT i, low, high, (low + high) / 2 AS mid,
      (SELECT -sum(x / z * ln(x / z)) > (SELECT h0 + 0.5 * (h1 - h0) FROM g) OR max(x / z / share) / min(x / z / share) > 8.0
        FROM (SELECT share, pow(share, (b.low + b.high) / 2) AS x, sum(pow(share, (b.low + b.high) / 2)) OVER () AS z FROM p)) AS f
    FROM b WHERE i < 50)),
a AS (SELECT round(high, 9) AS a FROM b WHERE i = 50),
m AS (SELECT source, tokens, CAST(round(pow(share, a) / (SELECT sum(pow(share, a)) FROM p, a) * 1000000000) AS BIGINT) AS weight_parts, a AS exponent FROM p, a),
k AS (SELECT max(CAST(ceil(CAST(tokens AS DECIMAL(18, 0)) * 1000000000 / greatest(weight_parts, 1)) AS BIGINT)) AS all_tokens FROM m),
n AS (SELECT source, tokens, weight_parts, exponent, CAST(CAST(weight_parts AS HUGEINT) * all_tokens // 1000000000 AS BIGINT) AS budget,
  greatest(all_tokens // 1000000, 1) AS n_blocks FROM m, k)
"""
_WORDS = r"""w AS (SELECT doc_id, source, text, greatest(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')), 1) AS tok FROM documents),"""

OP9_PLAN_SQL = f"WITH RECURSIVE {_WORDS} {_PLAN_CTES} SELECT source, tokens, weight_parts, exponent, budget, n_blocks FROM n"

OP9_SQL = rf"""
WITH RECURSIVE {_WORDS} {_PLAN_CTES},
e AS (SELECT w.doc_id, w.source, w.tok, n.tokens AS total, n.budget, n.n_blocks, unnest(range(greatest(CAST(ceil(n.budget / n.tokens) AS BIGINT), 1))) AS pass, md5(coalesce(w.text, '')) AS tx
  FROM w JOIN n ON w.source IS NOT DISTINCT FROM n.source),
x AS (SELECT *, md5('mix/' || pass || '/' || coalesce(CAST(doc_id AS VARCHAR), '') || '/' || tx) AS key FROM e),
s AS (SELECT *, sum(tok) OVER (PARTITION BY source ORDER BY pass, key ROWS UNBOUNDED PRECEDING) - tok AS before FROM x),
q AS (SELECT *, CAST(CAST(before AS HUGEINT) * n_blocks // budget AS BIGINT) AS block, md5('mix/block/' || key) AS ord FROM s WHERE before < budget)
SELECT doc_id, source, CAST(tok AS BIGINT) AS tokens, CAST(pass AS BIGINT) AS pass, block, row_number() OVER (PARTITION BY block ORDER BY ord, doc_id) AS position FROM q
"""
