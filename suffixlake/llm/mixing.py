"""Mixing of sources to target weights by Poisson replication.

The target gives each source a share of the output. A source with n rows and share w of a total of T rows repeats each
row at the mean rate w * T / n. The number of copies of a row is the inverse of the Poisson distribution at a
uniform number hashed from the row's id and a seed: the same in every run and on every executor, independent
of order. A rate over ``PIECE_RATE`` is cut into equal pieces, each inverted at a number of its own, and the draws are
added: a sum of Poisson draws is a Poisson draw, so a tiny source may repeat its rows any number of times. Rows are exploded by their count and dealt to partitions by a second hash,
then ordered by it inside each partition: read in partition order, the output is one random permutation.

Null sources form one group; shares of sources that do not occur are ignored, sources without a share get none.
A null id hashes as the word null. Repeated rows are replicated alike. An empty table stays empty.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: A table of groups this small is broadcast; beyond it the rates are joined by a shuffle.
BROADCAST_GROUPS = 10_000
#: Largest mean rate that is inverted in one piece, and the terms summed for it: the tail beyond them is below 1e-19, the
#: uniform numbers end 2e-15 short of one.
PIECE_RATE, TERMS = 16, 64


def hashed_uniform(*parts: Column) -> Column:
    """A number in (0, 1) from the first 48 bits of an MD5: every engine computes the same."""
    text = F.concat_ws("|", *[F.coalesce(p.cast("string"), F.lit("null")) for p in parts])
    return (F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("double") + 0.5) / float(1 << 48)


def poisson_cdf(rate: Column, most: int = TERMS) -> Column:
    """The first ``most`` values of the distribution function, as one array."""
    start = F.exp(-rate)
    step = lambda s, i: F.struct((s["term"] * rate / i).alias("term"), F.concat(s["cdf"], F.array(F.element_at(s["cdf"], -1) + s["term"] * rate / i)).alias("cdf"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(most - 1)), F.struct(start.alias("term"), F.array(start).alias("cdf")), step, lambda s: s["cdf"])


def poisson_inverse(u: Column, rate: Column, most: int = TERMS) -> Column:
    """Smallest k with CDF(k) >= u, ``most`` at the end of the terms."""
    return below(poisson_cdf(rate, most), u)


def below(cdf: Column, u: Column) -> Column:
    """How many values of ``cdf`` lie below ``u``: the inverse of the distribution."""
    return F.size(F.filter(cdf, lambda c: c < u))


def pieces_of(rate: Column) -> Column:
    return F.greatest(F.ceil(rate / PIECE_RATE), F.lit(1)).cast("int")


def poisson_copies(row_id: Column, seed: int, pieces: Column, cdf: Column) -> Column:
    """Copies of a row: the sum of the draws of all pieces, ``cdf`` being that of one piece."""
    return F.aggregate(F.sequence(F.lit(1), pieces), F.lit(0), lambda total, p: total + below(cdf, hashed_uniform(row_id, F.lit(seed), p)))


def source_rates(docs: DataFrame, source_col: str = "source", power: float = 0.5, total_factor: float = 1.0, shares: dict[str, float] | None = None) -> DataFrame:
    """``source_col, n, rate`` from counts of all rows. Without ``shares`` a source's share goes as n ** power."""
    counts = docs.groupBy(F.col(source_col).alias("g")).agg(F.count("*").alias("n"))
    if shares is None:
        weighed = counts.withColumn("w", F.pow(F.col("n").cast("double"), F.lit(power)))
    else:
        pairs = [x for k, v in shares.items() for x in (F.lit(k), F.lit(float(v)))]
        weighed = counts.withColumn("w", F.coalesce(F.element_at(F.create_map(*pairs), F.col("g")), F.lit(0.0)) if pairs else F.lit(0.0))
    sums = weighed.agg(F.sum("n").alias("all_n"), F.sum("w").alias("all_w"))
    return weighed.crossJoin(F.broadcast(sums)).select(  # one row of totals
        F.col("g").alias(source_col), "n", F.when(F.col("all_w") > 0, F.col("w") / F.col("all_w") * F.col("all_n") * total_factor / F.col("n")).otherwise(0.0).alias("rate")
    )


def mix_to_weights(
    docs: DataFrame, id_col: str = "doc_id", source_col: str = "source", power: float = 0.5, total_factor: float = 1.0, shares: dict[str, float] | None = None, seed: int = 17, copy_col: str | None = None
) -> DataFrame:
    """The columns of ``docs`` with each row as often as drawn, in a global random order; ``copy_col`` numbers the copies, in place of
    a column of ``docs`` with that name."""
    rates = source_rates(docs, source_col, power, total_factor, shares).select(F.col(source_col).alias("_g"), "rate")
    rates = rates.withColumn("_pieces", pieces_of(F.col("rate"))).withColumn("_cdf", poisson_cdf(F.col("rate") / F.col("_pieces")))  # once a source
    few = rates.limit(BROADCAST_GROUPS + 1).count() <= BROADCAST_GROUPS
    known = F.broadcast(rates) if few else rates
    names = docs.columns
    place_of = {c: f"c{i}" for i, c in enumerate(names)}
    base = docs.toDF(*place_of.values())  # own names, so that no column of the input can clash
    group, row_id = F.col(place_of[source_col]), F.col(place_of[id_col])
    joined = base.join(known, group.eqNullSafe(F.col("_g")), "left")
    copies = poisson_copies(row_id, seed, F.col("_pieces"), F.col("_cdf"))
    drawn = joined.withColumn("_n", copies).where("_n > 0").select(*base.columns, F.explode(F.sequence(F.lit(1), F.col("_n"))).alias("_copy"))
    place = F.xxhash64(F.lit(seed), row_id, F.col("_copy"))
    spread = drawn.withColumn("_place", place).repartition("_place").sortWithinPartitions("_place")
    kept = [F.col(k).alias(c) for c, k in place_of.items() if c.lower() != (copy_col or "").lower()]
    return spread.select(*kept, *([F.col("_copy").alias(copy_col)] if copy_col else []))
