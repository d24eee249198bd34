"""Mixing sources to target weights by Poisson replication.

A source's rate is its target share of the corpus over its share now (in
characters).  A document comes as often as a Poisson variable of that mean,
found by inverting the distribution at a uniform number hashed from seed and
doc_id: the same document has the same number of copies in every run, and no row
looks at another.  Rates have no upper limit: a mean above 500 is split evenly
into parts of at most 500, one hashed number each, whose Poisson variables add up
to one of the whole mean.  Copies are dealt out by a hash of seed, doc_id and copy
number, and sorted by it, which shuffles the whole output.

Null sources are one source.  Null and empty texts have no characters; a source
without any keeps its documents once (rate 1).  Rows of one doc_id have the same
number of copies; null doc_ids likewise.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from uncertain_rank.llm.scale import materialise, small_or_plain

UNIFORM_DIGITS = 13  # hexadecimal digits of the hash that make the uniform number
MOST_MEAN = 500.0  # of one draw: exp(-mean) stays far from the least double


def uniform(seed: int | str, key: Column) -> Column:
    digits = F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), F.coalesce(key.cast("string"), F.lit("null"))).cast("binary")), 1, UNIFORM_DIGITS)
    return F.conv(digits, 16, 10).cast("long").cast("double") / F.lit(float(16**UNIFORM_DIGITS))


def poisson_steps(rate: Column) -> Column:
    """The distribution function at 0, 1, 2, ... until what is left is below any hashed uniform number's step."""
    last = F.ceil(rate + 12 * F.sqrt(rate) + 30).cast("int")
    start = F.struct(F.exp(-rate).alias("p"), F.array(F.exp(-rate)).alias("f"))

    def step(state: Column, k: Column) -> Column:
        p = state["p"] * rate / k
        return F.struct(p.alias("p"), F.concat(state["f"], F.array(F.element_at(state["f"], -1) + p)).alias("f"))

    return F.aggregate(F.sequence(F.lit(1), last), start, step)["f"]


def source_rates(docs: DataFrame, source: str, text: str, weights: Mapping[str | None, float] | None, temperature: float) -> DataFrame:
    """One row for each source: rate. Without weights a source's target is its present share to the power ``temperature``."""
    sizes = docs.groupBy(F.col(source).alias("__source")).agg(F.sum(F.length(F.coalesce(F.col(text), F.lit("")))).alias("__chars"))
    if weights is None:
        target = F.pow(F.col("__chars").cast("double"), F.lit(temperature))
    else:
        target = F.coalesce(*[F.when(F.col("__source").eqNullSafe(F.lit(k)), F.lit(float(v))) for k, v in weights.items()], F.lit(0.0))
    wanted = materialise(sizes.withColumn("__target", target), "sources")
    whole = wanted.agg(F.sum("__chars").alias("c"), F.sum("__target").alias("t")).first()
    chars, targets = float(whole["c"] or 0), float(whole["t"] or 0)
    rate = F.when((F.col("__chars") > 0) & F.lit(targets > 0), F.lit(chars) * F.col("__target") / F.lit(targets or 1.0) / F.col("__chars")).otherwise(F.lit(1.0))
    return wanted.select("__source", F.round(rate, 9).alias("__rate"))


def mix(
    docs: DataFrame, source: str = "source", text: str = "text", doc_id: str = "doc_id", weights: Mapping[str | None, float] | None = None,
    temperature: float = 0.7, seed: int = 7, shuffle: bool = True,
) -> DataFrame:
    """``docs`` with each row as often as its source's rate says, plus rate, n_copies, copy_no (from 1) and shuffle_key."""
    added = ("rate", "n_copies", "copy_no", "shuffle_key")
    own = docs.drop(*[c for c in docs.columns if c.lower() in added])
    parts = F.greatest(F.ceil(F.col("__rate") / MOST_MEAN), F.lit(1)).cast("int")
    rates = source_rates(docs, source, text, weights, temperature).withColumn("__parts", parts)
    rates = small_or_plain(rates.withColumn("__steps", poisson_steps(F.col("__rate") / F.col("__parts"))), 20_000)
    draw = lambda u: F.size(F.filter("__steps", lambda f: f <= u))
    named = F.coalesce(F.col(doc_id).cast("string"), F.lit("null"))
    further = F.aggregate(F.sequence(F.lit(2), F.col("__parts")), F.lit(0), lambda n, i: n + draw(uniform(f"part{seed}", F.concat_ws(":", i.cast("string"), named))))
    joined = own.join(rates, own[source].eqNullSafe(rates["__source"]), "left")
    counted = joined.withColumn("n_copies", draw(uniform(seed, F.col(doc_id))) + F.when(F.col("__parts") > 1, further).otherwise(0)).withColumnRenamed("__rate", "rate").drop("__source", "__parts", "__steps")
    copies = counted.where("n_copies > 0").withColumn("copy_no", F.explode(F.sequence(F.lit(1), F.col("n_copies"))))
    key = F.md5(F.concat_ws(":", F.lit(f"order{seed}"), F.coalesce(F.col(doc_id).cast("string"), F.lit("null")), F.col("copy_no").cast("string")).cast("binary"))
    out = copies.withColumn("shuffle_key", key)
    return out.repartition(F.col("shuffle_key")).sortWithinPartitions("shuffle_key") if shuffle else out


SQL = """
WITH sized AS (SELECT source, sum(length(coalesce(text, ''))) AS chars FROM documents GROUP BY source),
goal AS (SELECT source, chars, pow(chars::DOUBLE, 0.7::DOUBLE) AS target FROM sized),
rates AS (
  SELECT source, least(round(CASE WHEN chars > 0 THEN (SELECT sum(chars) FROM goal)::DOUBLE * target / (SELECT sum(target) FROM goal) / chars ELSE 1 END, 9), 500) AS rate FROM goal),
hashed AS (
  SELECT d.*, ('0x' || substr(md5('7:' || coalesce(doc_id::VARCHAR, 'null')), 1, 13))::BIGINT::DOUBLE / 4503599627370496::DOUBLE AS u FROM documents d),
terms AS (
  SELECT source, rate, k, exp(-rate) * pow(rate, k) / gamma(k + 1) AS p FROM rates, range(0, 60) t(k)),
steps AS (SELECT source, rate, k, sum(p) OVER (PARTITION BY source ORDER BY k) AS f FROM terms),
counted AS (
  SELECT h.doc_id, h.text, h.lang, h.source, h.n_chars, s.rate, count(*) FILTER (WHERE s.f <= h.u) AS n_copies
  FROM hashed h JOIN steps s ON h.source IS NOT DISTINCT FROM s.source GROUP BY ALL)
SELECT doc_id, text, lang, source, n_chars, rate, n_copies::INTEGER AS n_copies, c::INTEGER AS copy_no,
       md5('order7:' || coalesce(doc_id::VARCHAR, 'null') || ':' || c::VARCHAR) AS shuffle_key
FROM counted, unnest(range(1, n_copies + 1)) t(c)
"""
