"""Mixing sources to target weights by Poisson replication, in DataFrame functions alone.

Each source has a target weight; the rate of a source is the mean number of
times that one of its documents is to be repeated so that the sources' shares
of all characters meet the weights. Each document draws its count from a
Poisson distribution of that mean: a uniform number made from a hash of seed
and id is put through the inverse of the distribution function. The count is
exploded into copies, and copies are dealt and sorted by another hash, which
shuffles them globally. Rates beyond ``PART`` are drawn as a sum of several
Poisson numbers, so no probability underflows.

Edge cases: null sources form a source of their own; null ids hash as the
empty text; repeated rows draw the same count; a source without characters
counts a character a row; an empty table stays empty; further columns pass
through, and helper columns take names that the table lacks.

Scale: one partial aggregation gives the sources' sizes. The table of sources
is broadcast only if counted small, and joined by shuffle beyond that; the
one large shuffle deals copies by a hash, so a hot source spreads evenly.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

#: Largest mean that one draw inverts; its distribution function gets ``TAIL`` entries.
PART = 50.0
TAIL = 160
#: Smoothing of the sources' own shares if no weights are given: 1 keeps them, 0 evens them out.
TEMPERATURE = 0.5
SEED = "mix-1"


def uniform(*parts: Column) -> Column:
    """A number in (0, 1) from 52 bits of an MD5 hash; the same in any engine."""
    bits = F.conv(F.substring(F.md5(F.concat_ws("|", *parts)), 1, 13), 16, 10).cast("double")
    return (bits + 0.5) / F.lit(float(2**52))


def source_rates(docs: DataFrame, weights: dict[str, float] | None = None, epochs: float = 1.0) -> DataFrame:
    """(mix_source, rate, parts, cdf): one row per source."""
    size = F.greatest(F.length(F.coalesce("text", F.lit(""))), F.lit(1)).cast("long")
    sizes = docs.groupBy(F.col("source").alias("mix_source")).agg(F.sum(size).alias("chars"))
    if weights is None:
        sizes = sizes.withColumn("weight", F.pow(F.col("chars").cast("double"), F.lit(TEMPERATURE)))
    else:
        given = F.create_map(*[F.lit(x) for pair in weights.items() for x in pair]) if weights else F.create_map().cast("map<string,double>")
        sizes = sizes.withColumn("weight", F.coalesce(given[F.coalesce("mix_source", F.lit(""))], F.lit(0.0)).cast("double"))
    total = sizes.agg(F.sum("chars").alias("all_chars"), F.sum("weight").alias("all_weight"))
    rate = F.coalesce(F.lit(float(epochs)) * F.col("all_chars") * F.try_divide("weight", "all_weight") / F.col("chars"), F.lit(0.0))
    rates = sizes.join(F.broadcast(total)).select("mix_source", rate.alias("rate"))
    rates = rates.withColumn("parts", F.greatest(F.ceil(F.col("rate") / PART), F.lit(1)).cast("int"))
    return rates.withColumn("cdf", F.expr(f"""
        transform(sequence(0, {TAIL}), n -> aggregate(sequence(0, n),
            named_struct('p', exp(-rate / parts), 'c', cast(0 as double)),
            (s, i) -> named_struct('p', s.p * (rate / parts) / (i + 1), 'c', s.c + s.p), s -> s.c))"""))


def replicate(docs: DataFrame, weights: dict[str, float] | None = None, epochs: float = 1.0, seed: str = SEED) -> DataFrame:
    """``docs`` with each row as often as it drew, plus ``copy_no`` and ``mix_rate``, globally shuffled."""
    rates = common.small_side(source_rates(docs, weights, epochs)) if docs.columns else docs
    free = lambda name: name if name not in docs.columns else free(f"_{name}")
    copy, rate, place, made = free("copy_no"), free("mix_rate"), free("mix_place"), free("mix_draws")
    side = rates.select(*[F.col(c).alias(free(f"mix_side_{c}")) for c in rates.columns])
    s, r, parts, cdf = side.columns
    key = F.coalesce(F.col("doc_id").cast("string"), F.lit(""))
    joined = docs.join(side, docs["source"].eqNullSafe(side[s]))
    us = F.transform(F.sequence(F.lit(1), F.col(parts)), lambda i: uniform(F.lit(seed), key, i.cast("string")))
    drawn = joined.withColumn(made, F.aggregate(us, F.lit(0), lambda n, u: n + F.size(F.filter(F.col(cdf), lambda c: c < u))))
    copies = drawn.where(F.col(made) > 0).withColumn(copy, F.explode(F.expr(f"sequence(0, `{made}` - 1)")))
    copies = copies.withColumn(place, F.md5(F.concat_ws("|", F.lit(seed), F.lit("place"), key, F.col(copy).cast("string"))))
    dealt = copies.withColumn(rate, F.col(r)).select(*docs.columns, copy, rate, place)
    return dealt.repartition(place).sortWithinPartitions(place).drop(place)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = replicate(common.load(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "source", F.col("copy_no").cast("long").alias("copy"), F.round("mix_rate", 6).alias("rate"))


def sql() -> str:
    return f"""
with s as (select source, sum(greatest(length(coalesce(text, '')), 1))::bigint chars from documents group by source),
w as (select source, chars, pow(chars::double, {TEMPERATURE}::double) weight from s),
r as (select source, (select sum(chars) from w)::double * (weight / (select sum(weight) from w)) / chars rate from w),
p as (select source, rate, greatest(ceil(rate / {PART}), 1)::int parts from r),
recursive_terms as (select source, rate, parts, unnest(range(0, {TAIL + 1})) n from p),
q as (select source, rate, parts, n, exp(-rate / parts + n * ln(rate / parts) - lgamma(n + 1)) pr from recursive_terms),
c as (select source, rate, parts, sum(pr) over (partition by source order by n rows unbounded preceding) cdf from q),
l as (select source, rate, parts, list(cdf) cdf from c group by all),
u as (select d.doc_id, d.source, l.rate, l.cdf, unnest(range(1, l.parts + 1)) i from documents d join l on d.source is not distinct from l.source),
v as (select doc_id, source, rate, cdf, (('0x' || substr(md5('{SEED}|' || coalesce(doc_id::varchar, '') || '|' || i), 1, 13))::bigint + 0.5::double) / {2**52}::double x from u),
m as (select doc_id, source, rate, sum(len(list_filter(cdf, lambda k: k < x))) n from v group by all)
select doc_id, source, unnest(range(0, n::bigint))::bigint as copy, round(rate, 6) rate from m where n > 0"""
