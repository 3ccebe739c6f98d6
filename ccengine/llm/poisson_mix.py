"""Mixing sources to target weights by Poisson replication (DataFrame functions only).

Each source has a mean repetition rate: its target share of the corpus divided by its share
now. A document's number of copies is the inverse Poisson distribution at a uniform number
seeded by its id, so it does not depend on partitions or retries. Rates above RATE_STEP are
drawn as sums of independent parts, which keeps the distribution exact without underflow.
There is no bound on rates: parts and copies are counted as 64-bit numbers and listed in
steps of STEP, so a source of a few bytes in a large corpus makes many rows but never a long array.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ccengine.llm.text import free_name, hex_number

RATE_STEP, STEP = 50.0, 10_000
MAX_BROADCAST_SOURCES = 20_000  # a rate row has at most some 2 kB, so at most 40 MB are broadcast


def uniform(*parts: Column) -> Column:
    """Number in [0, 1) with 52 bits from the MD5 of the parts."""
    return hex_number(F.md5(F.concat_ws(":", *parts))) / F.lit(float(1 << 52))


def poisson_cdf(rate: Column) -> Column:
    """Distribution function of a Poisson variable at 0, 1, ... up to far beyond the mean."""
    last = F.ceil(rate + 12 * F.sqrt(rate) + 20).cast("int")
    p0 = F.exp(-rate)
    start = F.struct(p0.alias("p"), p0.alias("c"), F.array(p0).alias("a"))

    def add(s: Column, k: Column) -> Column:
        p = s["p"] * rate / k
        return F.struct(p.alias("p"), (s["c"] + p).alias("c"), F.array_append(s["a"], s["c"] + p).alias("a"))

    return F.aggregate(F.sequence(F.lit(1), last), start, add)["a"]


def steps(n: Column) -> Column:
    """Arrays of up to STEP numbers that together are 1 to n are told by their place: 0, 1, ... (n at least 1)."""
    return F.sequence(F.lit(0).cast("long"), F.floor((n - 1) / STEP).cast("long"))


def step_numbers(place: Column, n: Column) -> Column:
    """The numbers of one such array."""
    return F.sequence(place * STEP + 1, F.least(n, (place + 1) * STEP))


def source_rates(docs: DataFrame, source: str = "source", text: str = "text", weights: dict[str, float] | None = None) -> DataFrame:
    """(_src, _rate, _parts, _cdf) of each source; sizes are UTF-8 bytes of whole texts.

    weights None: all sources equal. Sources without a weight get 0; weights are scaled to
    sum to 1 over the sources there are. A source without bytes has rate 0.
    """
    size = docs.groupBy(F.coalesce(F.col(source).cast("string"), F.lit("")).alias("_src")).agg(F.sum(F.octet_length(F.coalesce(F.col(text), F.lit("")))).alias("_b"))
    if weights is None:
        size = size.withColumn("_w", F.lit(1.0))
    else:
        named = docs.sparkSession.createDataFrame(list(weights.items()) or [("", 0.0)], "_src string, _w double")
        size = size.join(F.broadcast(named), "_src", "left").withColumn("_w", F.coalesce("_w", F.lit(0.0)))
    total = size.agg(F.sum("_b").alias("_tb"), F.sum("_w").alias("_tw"))
    r = size.join(F.broadcast(total))  # one row
    rate = F.when((F.col("_b") > 0) & (F.col("_tw") > 0), F.col("_w") / F.col("_tw") * F.col("_tb") / F.col("_b")).otherwise(0.0)
    r = r.select("_src", rate.alias("_rate")).withColumn("_parts", F.greatest(F.lit(1), F.ceil(F.col("_rate") / RATE_STEP)).cast("long"))
    return r.withColumn("_cdf", F.when(F.col("_rate") > 0, poisson_cdf(F.col("_rate") / F.col("_parts"))))


def mix(docs: DataFrame, weights: dict[str, float] | None = None, seed: int = 1, id_col: str = "doc_id", source: str = "source", text: str = "text", shuffle: bool = True) -> DataFrame:
    """docs repeated by their Poisson counts, with copy_no, n_copies and shuffle_key, in random order.

    The order is that of a hash of seed, id and copy, within partitions dealt by the same
    hash. Null sources are the source ""; null ids draw as the id "null"; equal rows draw
    equal counts. Added names get underscores if taken. Documents with count 0 go.
    """
    rates = source_rates(docs, source, text, weights)
    many = rates.select("_src").limit(MAX_BROADCAST_SOURCES + 1).count() > MAX_BROADCAST_SOURCES
    packed = docs.select(F.struct("*").alias("_row"), F.coalesce(F.col(source).cast("string"), F.lit("")).alias("_src"), F.coalesce(F.col(id_col).cast("string"), F.lit("null")).alias("_id"))
    j = packed.join(rates if many else F.broadcast(rates), "_src").where("_rate > 0")
    cdf = F.col("_cdf")
    draw = lambda k: F.size(F.filter(cdf, lambda c: c <= uniform(F.lit(str(seed)), F.lit("copies"), F.col("_id"), k.cast("string"))))
    one = F.col("_u")
    j = j.withColumn("_u", uniform(F.lit(str(seed)), F.lit("copies"), F.col("_id"), F.lit("1")))
    zero, parts = F.lit(0).cast("long"), F.col("_parts")
    many_draws = F.aggregate(steps(parts), zero, lambda a, p: a + F.aggregate(step_numbers(p, parts), zero, lambda b, k: b + draw(k)))
    n = F.when(parts == 1, F.size(F.filter(cdf, lambda c: c <= one)).cast("long")).otherwise(many_draws)
    j = j.withColumn("_n", n).drop("_cdf", "_u").where("_n > 0")
    j = j.withColumn("_s", F.explode(steps(F.col("_n")))).withColumn("_c", F.explode(step_numbers(F.col("_s"), F.col("_n"))))
    key = hex_number(F.md5(F.concat_ws(":", F.lit(str(seed)), F.lit("place"), "_id", F.col("_c").cast("string"))))
    taken = docs.columns
    out = j.select("_row.*", F.col("_c").cast("long").alias(free_name(taken, "copy_no")), F.col("_n").cast("long").alias(free_name(taken, "n_copies")), key.alias(k := free_name(taken, "shuffle_key")))
    return out.repartition(k).sortWithinPartitions(k) if shuffle else out


def query(spark, d: str) -> DataFrame:
    """Every copy that an equal weighting of sources draws, in shuffled order."""
    docs = spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text", "source")
    return mix(docs).select("doc_id", "source", "copy_no", "n_copies", "shuffle_key", F.md5(F.coalesce("text", F.lit(""))).alias("text_md5"))


ORACLE = r"""
WITH s AS (SELECT coalesce(source, '') s, sum(strlen(coalesce(text, ''))) b FROM documents GROUP BY 1),
t AS (SELECT sum(b) tb, count(*) n FROM s),
r AS (SELECT s, CASE WHEN b > 0 THEN 1.0::DOUBLE / n * tb / b ELSE 0 END rate FROM s, t),
c AS (SELECT s, rate, k, sum(exp(-rate + k * ln(rate) - lgamma(k + 1))) OVER (PARTITION BY s ORDER BY k) cdf FROM r, range(0, 200) q(k) WHERE rate > 0),
l AS (SELECT s, list(cdf ORDER BY k) cdf FROM c GROUP BY s),
n AS (SELECT doc_id, source, md5(coalesce(text, '')) text_md5, len(list_filter(cdf, lambda x: x <= ('0x' || substr(md5('1:copies:' || doc_id || ':1'), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE)) n FROM documents JOIN l ON l.s = coalesce(source, '')),
e AS (SELECT *, unnest(range(1, n + 1)) c FROM n)
SELECT doc_id, source, c AS copy_no, n::BIGINT AS n_copies, ('0x' || substr(md5('1:place:' || doc_id || ':' || c), 1, 13))::BIGINT AS shuffle_key, text_md5 FROM e"""
