"""Mixing sources to target weights by Poisson replication.

Source s with ``size`` characters and target weight w gets the mean repetition rate ``budget * w / sum(w) / size``. A document's
number of copies is the inverse Poisson distribution at a uniform number hashed from its id and a seed, so that it depends on
nothing but id, seed and rate: the expected output meets the weights, and recomputing a lost task gives the same copies. Rates over
``SPLIT`` are drawn as a sum of equal independent parts, since exp(-rate) would leave the range of doubles. The copies are
dealt over all partitions by a hash of id and copy number and ordered inside them by it: a global shuffle.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import scratch

SPLIT = 256.0


def uniform(key: Column, seed: int, draw: Column) -> Column:
    """A number in [0, 1) from the first 52 bits of an MD5 digest."""
    text = F.concat_ws("|", F.lit(str(seed)), F.coalesce(key.cast("string"), F.lit("")), draw.cast("string"))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 13), 16, 10).cast("long") / F.lit(float(1 << 52))


def poisson_table(rate: Column) -> Column:
    """P(X <= k) for k = 0, 1, ... until what is left is below the resolution of doubles."""
    last = F.ceil(rate + 12 * F.sqrt(rate) + 30).cast("int")
    start = F.struct(F.exp(-rate).alias("term"), F.exp(-rate).alias("total"), F.array(F.exp(-rate)).alias("cdf"))

    def step(acc, k):
        term = acc["term"] * rate / k
        return F.struct(term.alias("term"), (acc["total"] + term).alias("total"), F.array_append(acc["cdf"], acc["total"] + term).alias("cdf"))

    return F.aggregate(F.sequence(F.lit(1), last), start, step, lambda acc: acc["cdf"])


def rates(docs: DataFrame, by: str = "source", weights: dict[str, float] | None = None, exponent: float = 0.5, budget: float = 1.0) -> DataFrame:
    """(key, rate): one row for each source, the null source included.

    Without ``weights`` a source's weight is its size to the power ``exponent``; with them, sources that are not listed get none.
    ``budget`` is the output's size over the input's. Sources without a character keep rate 1 (nothing to weigh).
    """
    sizes = docs.groupBy(F.col(by).cast("string").alias("key")).agg(F.sum(F.coalesce(F.length("text"), F.lit(0))).cast("double").alias("size"))
    if weights is None:
        weighed = sizes.withColumn("weight", F.pow("size", F.lit(exponent)))
    else:
        weighed = sizes.withColumn("weight", F.coalesce(*[F.when(F.col("key") == k, F.lit(float(w))) for k, w in weights.items()], F.lit(0.0)))
    total = weighed.agg(F.sum("weight").alias("all_weight"), F.sum("size").alias("all_size"))
    rate = F.when(F.col("size") <= 0, F.lit(1.0)).when(F.col("all_weight") <= 0, F.lit(0.0)).otherwise(budget * F.col("all_size") * F.col("weight") / F.col("all_weight") / F.col("size"))
    return weighed.join(F.broadcast(total)).select("key", rate.alias("rate"))  # one row: bounded


def mix(docs: DataFrame, by: str = "source", weights: dict[str, float] | None = None, exponent: float = 0.5, budget: float = 1.0, seed: int = 17) -> DataFrame:
    """``docs`` with each row repeated by its count, plus ``copy`` (from 1), in globally shuffled order.

    A null id draws like the empty string; rows that repeat an id draw the same count each; null and empty texts count no
    characters but draw like others of their source. An empty table gives none. Other columns pass, whatever their names; one named copy is replaced.
    """
    table = rates(docs, by, weights, exponent, budget)
    parts = F.greatest(F.lit(1), F.ceil(F.col("rate") / SPLIT)).cast("int")
    table = table.select("key", parts.alias("parts"), (F.col("rate") / parts).alias("part")).select("key", "parts", poisson_table(F.col("part")).alias("cdf"))
    table = scratch(table, "rates")  # a written table has a size, by which the join below is a broadcast only where it is small
    columns = [c for c in docs.columns if c != "copy"]
    nested = docs.select(F.struct(*[F.col(f"`{c}`") for c in columns]).alias("row"), F.col(by).cast("string").alias("own"), F.col("doc_id").alias("id"))
    # Equal to null-safe equality, but a hash join: how the small side gets there is for its measured size to decide.
    joined = nested.join(table, F.col("own").eqNullSafe(F.col("key")))
    drawn = F.aggregate(
        F.sequence(F.lit(1), F.col("parts")),
        F.lit(0),
        lambda acc, i: acc + F.size(F.filter(F.col("cdf"), lambda c: c <= uniform(F.col("id"), seed, i))),
    )
    one = F.size(F.filter(F.col("cdf"), lambda c: c <= F.col("u")))
    counted = joined.withColumn("u", uniform(F.col("id"), seed, F.lit(1))).withColumn("n", F.when(F.col("parts") == 1, one).otherwise(drawn)).where("n > 0")
    copies = counted.select("row", "id", F.explode(F.sequence(F.lit(1), F.col("n"))).alias("nth"))
    order = F.xxhash64(F.lit(seed), "id", "nth")
    dealt = copies.repartition(order).sortWithinPartitions(order, "nth")
    return dealt.select(*[F.col(f"row.`{c}`").alias(c) for c in columns], F.col("nth").alias("copy"))


ORACLE_SQL = """
    WITH RECURSIVE sizes AS (
        SELECT source AS key, CAST(sum(coalesce(length(text), 0)) AS DOUBLE) AS size FROM documents GROUP BY source
    ), rates AS (
        SELECT key, CASE WHEN size <= 0 THEN 1.0 ELSE 1.0 * (SELECT sum(size) FROM sizes) * pow(size, 0.5) / (SELECT sum(pow(size, 0.5)) FROM sizes) / size END AS rate
        FROM sizes
    ), cdf AS (
        SELECT key, rate, 0 AS k, exp(-rate) AS term, exp(-rate) AS total FROM rates
        UNION ALL
        SELECT key, rate, k + 1, term * rate / (k + 1), total + term * rate / (k + 1) FROM cdf WHERE k < ceil(rate + 12 * sqrt(rate) + 30)
    ), lists AS (
        SELECT key, list(total ORDER BY k) AS totals FROM cdf GROUP BY key
    ), drawn AS (
        SELECT d.*, CAST('0x' || substr(md5('17|' || coalesce(CAST(doc_id AS VARCHAR), '') || '|1'), 1, 13) AS BIGINT) / CAST(4503599627370496 AS DOUBLE) AS u, totals
        FROM documents d JOIN lists ON d.source IS NOT DISTINCT FROM lists.key
    )
    SELECT doc_id, text, lang, source, n_chars, CAST(unnest(generate_series(1, len(list_filter(totals, lambda c: c <= u)))) AS INTEGER) AS copy FROM drawn
"""
