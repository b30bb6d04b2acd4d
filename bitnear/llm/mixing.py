"""Mixing sources to target weights by Poisson replication, in built-in functions only.

Every source has a target share of the mixture.  Its mean repetition rate is share x size of the mixture / size of the
source, sizes in characters.  A document's number of copies is the value of the Poisson distribution with that mean at
a uniform number hashed from seed and doc_id: the same document gets the same copies in any run, plan or partition,
and a larger rate never gives it fewer.  Copies are exploded and the whole mixture is shuffled by a hash.

Rates above ``STEP`` are sums of equal parts, each drawn by its own hash, so that exp(-rate) never underflows.

Weights are given by source, or follow the temperature rule: share proportional to size ** temperature.  Source sizes
are pre-aggregated; up to ``MOST_SOURCES`` sources their rates are broadcast, beyond that they are joined by source and
salt, so a hot source's documents spread over ``SALTS`` tasks.

Edge cases: a null source is a source of its own; a source without a weight, or of size 0, has rate 0 and leaves; a
null text has length 0 and goes with its source; rows with a null doc_id draw as if their id were the word null;
repeated rows draw alike; further columns pass through whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

STEP = 16.0
MOST_SOURCES = 10_000
SALTS = 64
#: Terms after which the tail of a Poisson distribution with a mean of at most STEP is below 2^-60.
TERMS = 80
TEMPERATURE = 0.5


def uniform(*parts: Column | str) -> Column:
    """A number in [0, 1) from the md5 of the parts: its first 52 bits."""
    text = F.md5(F.concat_ws(":", *parts))
    return F.conv(F.substring(text, 1, 13), 16, 10).cast("long") / F.lit(float(1 << 52))


def poisson_at(u: Column, rate: Column) -> Column:
    """The least count whose Poisson distribution function is over ``u``; ``rate`` is at most STEP."""
    start = F.struct(F.exp(-rate).alias("term"), F.exp(-rate).alias("cdf"), F.lit(0).alias("count"))

    def step(acc: Column, i: Column) -> Column:
        term = acc["term"] * rate / i
        return F.struct(term.alias("term"), (acc["cdf"] + term).alias("cdf"), (acc["count"] + F.when(acc["cdf"] <= u, 1).otherwise(0)).alias("count"))

    return F.aggregate(F.sequence(F.lit(1), F.lit(TERMS)), start, step, lambda acc: acc["count"])


def rates(docs: DataFrame, weights: dict[str, float] | None, temperature: float, size: float | None) -> DataFrame:
    """``source, rate`` of the sources that stay."""
    sizes = docs.groupBy(F.col("source").cast("string").alias("source")).agg(F.sum(F.coalesce(F.length(F.col("text").cast("string")), F.lit(0)).cast("double")).alias("size"))
    if weights is None:
        shares = sizes.withColumn("share", F.pow("size", F.lit(float(temperature))))
    else:
        given = docs.sparkSession.createDataFrame([(k, float(v)) for k, v in weights.items()] or [], "source string, share double")
        shares = sizes.join(F.broadcast(given), sizes["source"].eqNullSafe(given["source"])).select(sizes["source"], "size", "share")
    totals = shares.where("size > 0").agg(F.sum("size").alias("all_size"), F.sum("share").alias("all_shares"))
    wanted = F.col("all_size") if size is None else F.lit(float(size))
    both = shares.where("size > 0 and share > 0").crossJoin(F.broadcast(totals))  # one row of totals
    return both.select("source", (F.col("share") / F.col("all_shares") * wanted / F.col("size")).alias("rate"))


def mix(docs: DataFrame, weights: dict[str, float] | None = None, temperature: float = TEMPERATURE, size: float | None = None, seed: int = 7) -> DataFrame:
    """The columns of ``docs``, then ``copy`` (from 0), ``n_copies`` and ``shuffle_key``; in hashed order within partitions.

    ``size``: characters of the mixture; as many as the sources that stay have, by default.
    """
    names = docs.columns
    n = len(names)
    plain = docs.toDF(*[f"c{k}" for k in range(n)])
    doc_id = F.coalesce(F.col(f"c{names.index('doc_id')}").cast("string"), F.lit("null"))
    source = F.col(f"c{names.index('source')}").cast("string")
    table = rates(docs, weights, temperature, size).select(F.col("source").alias("rate_source"), "rate")
    # whether any source is beyond the bound, in one row
    few = table.limit(MOST_SOURCES + 1).count() <= MOST_SOURCES
    if few:
        rated = plain.join(F.broadcast(table), source.eqNullSafe(F.col("rate_source")))
    else:
        salted = table.withColumn("rate_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        rated = plain.withColumn("own_salt", F.pmod(F.xxhash64(doc_id), F.lit(SALTS)).cast("int")).join(salted, source.eqNullSafe(F.col("rate_source")) & (F.col("own_salt") == F.col("rate_salt")))
    parts = F.greatest(F.lit(1), F.ceil(F.col("rate") / STEP)).cast("int")
    draws = F.transform(F.sequence(F.lit(1), parts), lambda i: poisson_at(uniform(F.lit(f"copies-{seed}"), doc_id, i.cast("string")), F.col("rate") / parts))
    counted = rated.withColumn("n_copies", F.aggregate(draws, F.lit(0), lambda s, x: s + x)).where("n_copies > 0")
    copies = counted.withColumn("copy", F.explode(F.sequence(F.lit(0), F.col("n_copies") - 1)))
    keyed = copies.withColumn("shuffle_key", F.md5(F.concat_ws(":", F.lit(f"order-{seed}"), doc_id, F.col("copy").cast("string"))))
    dealt = keyed.repartition("shuffle_key").sortWithinPartitions("shuffle_key")
    return dealt.select(*[F.col(f"c{k}") for k in range(n)], "copy", "n_copies", "shuffle_key").toDF(*names, "copy", "n_copies", "shuffle_key")


def mixture(docs: DataFrame) -> DataFrame:
    """The mixture at temperature 0.5 over the whole table."""
    return mix(docs).select("doc_id", "text", "lang", "source", "copy", "n_copies", "shuffle_key")


ORACLE = """
WITH RECURSIVE sizes AS (
    SELECT source, sum(coalesce(length(text), 0))::DOUBLE AS size FROM documents GROUP BY source
), totals AS (
    SELECT sum(size) AS all_size, sum(pow(size, 0.5)) AS all_shares FROM sizes WHERE size > 0
), rates AS (
    SELECT source, pow(size, 0.5) / all_shares * all_size / size AS rate FROM sizes, totals WHERE size > 0
), parts AS (
    SELECT source, rate / greatest(1, ceil(rate / 16.0)) AS mean, greatest(1, ceil(rate / 16.0))::BIGINT AS n_parts FROM rates
), cdf(source, mean, count, term, below) AS (
    SELECT source, mean, 0, exp(-mean), exp(-mean) FROM parts
    UNION ALL
    SELECT source, mean, count + 1, term * mean / (count + 1), below + term * mean / (count + 1) FROM cdf WHERE count < 80
), steps AS (
    SELECT source, list(below ORDER BY count) AS levels FROM cdf GROUP BY source
), draws AS (
    SELECT d.doc_id, d.text, d.lang, d.source, s.levels,
        ('0x' || substr(md5('copies-7:' || d.doc_id || ':' || i), 1, 13))::BIGINT / 4503599627370496.0 AS u
    FROM documents d
    JOIN parts p ON d.source IS NOT DISTINCT FROM p.source
    JOIN steps s ON s.source IS NOT DISTINCT FROM p.source
    CROSS JOIN LATERAL (SELECT unnest(range(1, p.n_parts + 1)) AS i) AS k
), counts AS (
    SELECT doc_id, any_value(text) AS text, any_value(lang) AS lang, any_value(source) AS source,
        sum(len(list_filter(levels[1:80], lambda x: x <= u)))::INTEGER AS n_copies
    FROM draws GROUP BY doc_id
)
SELECT doc_id, text, lang, source, copy::INTEGER AS copy, n_copies, md5('order-7:' || doc_id || ':' || copy) AS shuffle_key
FROM (SELECT *, unnest(range(0, n_copies)) AS copy FROM counts WHERE n_copies > 0)
"""
