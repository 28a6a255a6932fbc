"""Mixing sources to target weights, with DataFrame functions only.

Tokens are added up by source; targets follow from weights by filling up to each
source's cap (twice its size) and sharing the rest by weight; a document is
emitted floor(rate) times and once more when a hash draw falls under the
fraction. Each source uses whichever of a few seeds brings its total nearest to
its target, so that reruns agree and few documents still come near it.

Defined results: null text has size 0; null source is a source of its own, last
in order; a source without words has target 0 and takes nothing; repeated rows
draw alike; an empty table gives an empty result; extra columns pass through
``mix_documents``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tilecomp.llm._tables import small, written

#: Fixed values of the mix.
WEIGHTS, SHARE, CAP = (5, 2, 1), 1.5, 2
SEEDS = 16
BROADCAST_SOURCES = 4096
WORDS = r"[^\x20\x09-\x0D]+"


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORDS)), F.lit(0)).cast("long")


def targets(sizes: DataFrame) -> DataFrame:
    """(source, source_size) with ``target`` and ``rate``.

    Sources fill in order of size per weight. One is capped while its cap is no
    more than its weight's share of what the earlier ones left; everything else
    shares the remainder by weight. The table has one row per source.
    """
    everything = Window.partitionBy()
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    fill = Window.orderBy("need", F.col("source").asc_nulls_last())
    before = fill.rowsBetween(Window.unboundedPreceding, -1)
    weight = F.element_at(F.array(*(F.lit(float(x)) for x in WEIGHTS)), (F.pmod(F.row_number().over(by_name) - 1, F.lit(len(WEIGHTS))) + 1).cast("int"))
    size = F.col("source_size").cast("double")
    ranked = (
        sizes.withColumn("weight", weight)
        .withColumn("need", size / F.col("weight"))
        .withColumn("rest", SHARE * F.sum(size).over(everything) - CAP * F.coalesce(F.sum(size).over(before), F.lit(0.0)))
        .withColumn("rest_weight", F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
        .withColumn("capped", CAP * size * F.col("rest_weight") <= F.col("weight") * F.col("rest"))
    )
    open_weight = F.sum(F.when(~F.col("capped"), F.col("weight")).otherwise(0.0)).over(everything)
    left = SHARE * F.sum(size).over(everything) - CAP * F.sum(F.when(F.col("capped"), size).otherwise(0.0)).over(everything)
    target = F.when(F.col("capped"), CAP * size).otherwise(F.col("weight") * left / open_weight)
    return (
        ranked.withColumn("target", target)
        .withColumn("rate", F.when(F.col("source_size") > 0, F.least(F.col("target") / size, F.lit(float(CAP)))).otherwise(0.0))
        .select("source", "source_size", "target", "rate")
    )


def draws(doc_id: Column, seeds: int = SEEDS) -> list[Column]:
    """Uniform numbers in [0, 1), 32 bits each, from digests of the id; four for each digest."""
    digest = [F.md5(F.concat(F.coalesce(doc_id.cast("string"), F.lit("null")), F.lit(f":{k}"))) for k in range((seeds + 3) // 4)]
    return [F.conv(F.substring(digest[k // 4], 8 * (k % 4) + 1, 8), 16, 10).cast("double") / float(1 << 32) for k in range(seeds)]


def plan(sized: DataFrame) -> DataFrame:
    """By source: source, source_size, target, rate and the seed that brings its total nearest to the target."""
    rates = written(targets(sized.groupBy("source").agg(F.sum("size").alias("source_size"))), "mix-rates")
    r = small(rates, BROADCAST_SOURCES).select(F.col("source").alias("mix_source"), "rate", "source_size")
    fraction = F.col("rate") - F.floor("rate")
    drawn = sized.join(r, F.col("source").eqNullSafe(F.col("mix_source")))
    miss = [
        F.abs(F.sum(F.when(u < fraction, F.col("size")).otherwise(0)).cast("double") - F.first(fraction) * F.first("source_size")).alias(f"miss{k}")
        for k, u in enumerate(draws(F.col("doc_id")))
    ]
    missed = drawn.groupBy("mix_source").agg(*miss)
    least = F.array_min(F.array(*(f"miss{k}" for k in range(SEEDS))))
    best = missed.select("mix_source", (F.array_position(F.array(*(f"miss{k}" for k in range(SEEDS))), least) - 1).cast("int").alias("seed"))
    return written(rates.join(best, F.col("source").eqNullSafe(F.col("mix_source")), "left").select("source", "source_size", "target", "rate", F.coalesce("seed", F.lit(0)).alias("seed")), "mix-plan")


def with_copies(sized: DataFrame) -> DataFrame:
    """Adds source_size, target and copies to rows that have doc_id, source and size."""
    p = small(plan(sized.select("doc_id", "source", "size")), BROADCAST_SOURCES).select(F.col("source").alias("mix_source"), "source_size", "target", "rate", "seed")
    u = F.element_at(F.array(*draws(F.col("doc_id"))), F.col("seed") + 1)
    copies = (F.floor("rate") + F.when(u < F.col("rate") - F.floor("rate"), 1).otherwise(0)).cast("long")
    return sized.join(p, F.col("source").eqNullSafe(F.col("mix_source"))).withColumn("copies", copies).drop("mix_source", "rate", "seed")


def sizes(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", "source", word_count(F.col("text")).alias("size"))


def mixing_report(docs: DataFrame) -> DataFrame:
    return with_copies(sizes(docs)).select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


def mix_documents(docs: DataFrame) -> DataFrame:
    """The documents, each repeated as often as the mix takes it; columns as given."""
    names = docs.columns
    held = F.struct(*(F.col(f"`{c}`") for c in names)).alias("row")
    sized = docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), held)
    out = with_copies(sized).where("copies > 0").withColumn("again", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))))
    return out.select(*(F.col("row").getField(c).alias(c) for c in names))
