"""Mixing sources to target weights: temperature mixing realised as budgeted block permutations, by DataFrame functions only.

Token shares of the sources are raised to an exponent and normalised. The exponent is bisected inside one expression until
no source is repeated more than a limit, or until the mixture's entropy meets a target. Each source then fills its token
quota by whole epochs and a part of one more. An epoch is a permutation of the source by a keyed digest; the last one stops
at the document that fills the quota. A document's place in its epochs, scaled to the unit interval, names the block that it
goes to, so every run of blocks has the mixture's weights. Texts are never shuffled: all decisions of a source are one row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from density_release.llm.common import discard, materialize, table

SEED, BLOCK_TOKENS, REPEAT_LIMIT = 7, 1_000_000, 2.0
STEPS, MAX_SOURCES, KEY_BITS, BUCKET_BITS = 40, 200_000, 52, 14
STEEPEST = 16.0
WORD_REGEX = r"[^\x20\x09-\x0D]+"


def token_count(text: Column) -> Column:
    """Words of a text; null has none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD_REGEX)), F.lit(0)).cast("long")


def place_key(doc_id: Column, epoch: Column, seed: int = SEED) -> Column:
    """52 bits of a keyed digest: a document's place in an epoch's permutation."""
    name = F.concat_ws(":", F.lit(str(seed)), epoch.cast("string"), F.coalesce(doc_id.cast("string"), F.lit("")))
    return F.conv(F.substring(F.md5(name), 1, 13), 16, 10).cast("long")


def source_key(source: Column) -> Column:
    """A source's name that is never null: a null source is one of its own, apart from the empty name."""
    return F.coalesce(F.concat(F.lit("="), source.cast("string")), F.lit(""))


def _exponent(shares: Column, wanted, most: float = 1.0) -> Column:
    """Bisection for the exponent in [0, most]; ``wanted(exponent, shares)`` says whether the exponent may be lowered."""
    start = F.struct(F.lit(0.0).alias("lo"), F.lit(float(most)).alias("hi"))

    def half(acc, _):
        mid = (acc["lo"] + acc["hi"]) / 2
        low = wanted(mid, shares)
        return F.struct(F.when(low, acc["lo"]).otherwise(mid).alias("lo"), F.when(low, mid).otherwise(acc["hi"]).alias("hi"))

    found = F.aggregate(F.sequence(F.lit(1), F.lit(STEPS)), start, half)["hi"]
    return F.ceil(found * 1e6) / F.lit(1e6)  # rounded to the side that keeps the limit


def source_plan(sizes: DataFrame, repeat_limit: float | None = REPEAT_LIMIT, entropy: float | None = None, budget: int | None = None) -> DataFrame:
    """One row for each source of ``sizes(source, tokens)``: ``source, tokens, share, exponent, weight, epochs, quota``.

    ``entropy`` (in nats) sets the exponent where it is given, else ``repeat_limit``. An entropy below that of the shares
    themselves is met by an exponent over one, up to ``STEEPEST``. ``budget`` is the mixture's tokens; None takes the least that
    gives every source one whole epoch. A source without tokens has weight zero and one epoch.
    """
    shares = sizes.where("tokens > 0").agg(F.array_sort(F.collect_list("tokens")).alias("t")).select("t", F.aggregate("t", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))
    shares = shares.select("total", F.transform("t", lambda x: x / F.col("total")).alias("s"))

    def norm(e, s):
        return F.aggregate(s, F.lit(0.0), lambda a, x: a + F.pow(x, e))

    if entropy is not None:

        def wanted(e, s):
            n = norm(e, s)
            one = lambda x: F.pow(x, e) / n
            return -F.aggregate(s, F.lit(0.0), lambda a, x: a + F.when(one(x) > 0, one(x) * F.log(one(x))).otherwise(0.0)) < F.lit(float(entropy))
    else:

        def wanted(e, s):
            ratio = F.transform(s, lambda x: F.pow(x, e - 1.0))
            most = F.array_max(ratio) / F.array_min(ratio) if budget is None else F.array_max(ratio) / norm(e, s) * F.lit(float(budget)) / F.col("total")
            return most <= F.lit(float(repeat_limit))

    fitted = shares.where(F.size("s") > 0).withColumn("exponent", _exponent(F.col("s"), wanted, 1.0 if entropy is None else STEEPEST))
    fitted = fitted.select("total", "exponent", norm(F.col("exponent"), F.col("s")).alias("norm"), F.array_min(F.transform("s", lambda x: F.pow(x, F.col("exponent") - 1.0))).alias("least"))
    share = F.when(F.col("tokens") > 0, F.col("tokens") / F.col("total"))
    ratio = F.pow(F.col("share"), F.col("exponent") - 1.0)
    scale = ratio / F.col("least") if budget is None else ratio / F.col("norm") * F.lit(float(budget)) / F.col("total")
    out = sizes.join(F.broadcast(fitted), F.lit(True), "left").withColumn("share", share)
    return out.select(
        "source", "tokens", F.coalesce("share", F.lit(0.0)).alias("share"), "exponent", F.coalesce(F.round(F.pow(F.col("share"), F.col("exponent")) / F.col("norm"), 9), F.lit(0.0)).alias("weight"), F.coalesce(F.round(scale, 9), F.lit(1.0)).alias("epochs")
    ).withColumn("quota", F.round(F.col("epochs") * F.col("tokens")).cast("long"))


def decisions(docs: DataFrame, seed: int = SEED, **options) -> DataFrame:
    """``source_plan`` with ``full`` epochs and ``last_key``: the largest place in the partial epoch that is still taken.

    The place is found among bucket totals, which a source's hot bucket cannot skew, and then inside the one bucket where the
    quota is met.
    """
    # texts are read once: what follows reads ids and counts
    flat = materialize(docs.select(source_key(F.col("source")).alias("source"), "doc_id", token_count(F.col("text")).alias("tokens")), "token-counts")
    sizes = materialize(flat.groupBy("source").agg(F.sum("tokens").alias("tokens")), "source-sizes")
    if sizes.count() > MAX_SOURCES:
        raise ValueError(f"over {MAX_SOURCES} sources; mix groups of sources first")
    plan = source_plan(sizes, **options)
    plan = plan.withColumn("full", F.floor("epochs").cast("int")).withColumn("rest", F.col("quota") - F.col("full") * F.col("tokens"))
    parts = flat.join(F.broadcast(plan.where("rest > 0").select("source", "full", "rest")), "source").withColumn("key", place_key(F.col("doc_id"), F.col("full") + 1, seed))
    bucket = F.shiftright("key", KEY_BITS - BUCKET_BITS)
    totals = parts.groupBy("source", "rest", bucket.alias("bucket")).agg(F.sum("tokens").alias("n"))
    run = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    crossing = totals.withColumn("before", F.coalesce(F.sum("n").over(run), F.lit(0))).where((F.col("before") < F.col("rest")) & (F.col("before") + F.col("n") >= F.col("rest")))
    crossing = crossing.select("source", "bucket", "before")
    inside = parts.withColumn("bucket", bucket).join(F.broadcast(crossing), ["source", "bucket"]).groupBy("source", "rest", "before", "key").agg(F.sum("tokens").alias("n"))
    run = Window.partitionBy("source").orderBy("key").rowsBetween(Window.unboundedPreceding, -1)
    last = inside.where("n > 0").withColumn("at", F.col("before") + F.coalesce(F.sum("n").over(run), F.lit(0))).where("at < rest").groupBy("source").agg(F.max("key").alias("last_key"))
    out = materialize(plan.join(last, "source", "left"), "source-decisions")  # a row for each source
    for done in (flat, sizes):
        discard(done)
    return out


def mix(docs: DataFrame, seed: int = SEED, block_tokens: int = BLOCK_TOKENS, **options) -> DataFrame:
    """``docs`` with ``epoch``, ``place`` and ``block``: a row for each time that a document is taken.

    All columns of ``docs`` are carried, but those named like a result give way to it; ``doc_id``, ``text`` and ``source`` are
    read. Null sources are one source of their own, null texts have no tokens. Rows that repeat a ``doc_id`` stand at the same place and are taken alike. An empty table
    gives an empty one. The plan has a row for each source; their number is checked before it is broadcast.
    """
    chosen = decisions(docs, seed, **options)
    budget = chosen.agg(F.sum("quota")).first()[0] or 0
    blocks = max(1, -(-int(budget) // block_tokens))
    p = chosen.select(F.col("source").alias("_mix_source"), F.col("full").alias("_full"), F.col("epochs").alias("_epochs"), F.col("last_key").alias("_last"))
    out = docs.join(F.broadcast(p), source_key(docs["source"]) == p["_mix_source"])
    more = (place_key(docs["doc_id"], F.col("_full") + 1, seed) <= F.col("_last")).cast("int")
    out = out.withColumn("_copies", F.col("_full") + F.coalesce(more, F.lit(0))).where("_copies > 0").withColumn("_epoch", F.explode(F.sequence(F.lit(1), F.col("_copies"))))
    place = (F.col("_epoch") - 1 + place_key(docs["doc_id"], F.col("_epoch"), seed) / F.lit(float(1 << KEY_BITS))) / F.col("_epochs")
    out = out.withColumn("_place", F.round(place, 9)).withColumn("_block", F.least(F.floor(F.col("_place") * F.lit(blocks)), F.lit(blocks - 1)).cast("long"))
    return out.select(*(docs[c] for c in docs.columns if c not in ("epoch", "place", "block")), F.col("_epoch").alias("epoch"), F.col("_place").alias("place"), F.col("_block").alias("block"))


def op5_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return mix(docs).select("doc_id", "source", "epoch", "place", "block")


QUERIES = {"op5_mix_sources": op5_mix_sources}

_KEY = "CAST('0x' || substr(md5('7:' || CAST({epoch} AS VARCHAR) || ':' || coalesce(CAST(doc_id AS VARCHAR), '')), 1, 13) AS BIGINT)"


def oracle(documents: str = "documents", columns: str = "doc_id, source") -> str:
    """DuckDB SQL for ``mix`` with the default limits over the table or query ``documents``."""
    return f"""
WITH RECURSIVE d AS (SELECT *, coalesce('=' || source, '') AS src, CAST(coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0) AS BIGINT) AS tokens FROM {documents}),
t AS (SELECT src, CAST(sum(tokens) AS BIGINT) AS tokens FROM d GROUP BY src),
s AS (SELECT src, tokens / (SELECT sum(tokens) FROM t) AS s FROM t WHERE tokens > 0),
ends AS (SELECT min(s) AS lo_s, max(s) AS hi_s FROM s),
b(i, lo, hi) AS (SELECT 0, CAST(0 AS DOUBLE), CAST(1 AS DOUBLE) UNION ALL
  SELECT i + 1, CASE WHEN ok THEN lo ELSE (lo + hi) / 2 END, CASE WHEN ok THEN (lo + hi) / 2 ELSE hi END
  FROM (SELECT b.*, pow(lo_s, (lo + hi) / 2 - 1) / pow(hi_s, (lo + hi) / 2 - 1) <= 2 AS ok FROM b, ends WHERE i < {STEPS})),
e AS (SELECT ceil(hi * 1000000) / 1000000 AS x FROM b WHERE i = {STEPS}),
p AS (SELECT t.src, t.tokens, coalesce(round(pow(s.s, x - 1) / pow(hi_s, x - 1), 9), 1) AS epochs FROM t LEFT JOIN s USING (src), e, ends),
q AS (SELECT *, CAST(floor(epochs) AS INT) AS whole, CAST(round(epochs * tokens) AS BIGINT) - CAST(floor(epochs) AS BIGINT) * tokens AS rest FROM p),
k AS (SELECT d.src, rest, {_KEY.format(epoch='whole + 1')} AS key, sum(d.tokens) AS n FROM d JOIN q ON d.src = q.src WHERE rest > 0 GROUP BY ALL),
c AS (SELECT src, rest, key, coalesce(sum(n) OVER (PARTITION BY src ORDER BY key ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS upto FROM k WHERE n > 0),
l AS (SELECT src, max(key) AS last_key FROM c WHERE upto < rest GROUP BY src),
n AS (SELECT greatest(1, CAST(ceil(sum(round(epochs * tokens)) / {BLOCK_TOKENS}) AS BIGINT)) AS blocks FROM q),
taken AS (SELECT d.*, whole, epochs, unnest(range(1, whole + 1 + CASE WHEN last_key IS NOT NULL AND {_KEY.format(epoch='whole + 1')} <= last_key THEN 1 ELSE 0 END)) AS epoch
  FROM d JOIN q ON d.src = q.src LEFT JOIN l ON d.src = l.src),
placed AS (SELECT *, round((epoch - 1 + {_KEY.format(epoch='epoch')} / 4503599627370496.0) / epochs, 9) AS place FROM taken)
SELECT {columns}, CAST(epoch AS INT) AS epoch, place, least(CAST(floor(place * blocks) AS BIGINT), blocks - 1) AS block FROM placed, n
"""


ORACLES = {"op5_mix_sources": oracle()}
