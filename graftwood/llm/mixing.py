"""Mixing sources to target weights by Pareto order sampling.

Every source has a share of the words wanted. A document of a source with target T and size S is due
lam = T / S copies, times its own weight where one is given. The whole copies floor(lam) are certain; the rest,
pi = lam - floor(lam), is the probability of one copy more. Documents are ranked by q = odds(u) / odds(pi) with u
uniform, and the first in rank fill what is left of the source's target, counted in words, up to the document
whose end lies nearest to it. u depends on doc_id and seed alone, so a rerun takes the same documents.

Ranking doesn't gather a source in one task: documents are dealt by (source, slice of rank), and a slice
starts at the sum of the slices before it. Only one row per source and slice meets by source.

Cases: a null text has size 0 and takes no words; a null source is a source of its own, last in order;
rows that repeat a doc_id are documents of their own that tie in rank, and among them those of smaller size,
then smaller text, come first; equal rows are interchangeable. An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .text import n_words, uniform

#: Fixed values of the contract.
WEIGHTS = (5, 2, 1)
SHARE = 1.5
MOST_COPIES = 2


def source_targets(sizes: DataFrame, weights: Sequence[float] = WEIGHTS, share: float = SHARE, most: float = MOST_COPIES) -> DataFrame:
    """source, source_size, due_size, target. sizes: source, size, own. One row per source.

    A target is min(most * size, level * weight) with the one level at which the targets add up, which is where
    handing on each excess by weight ends. Sources fill up in order of most * size / weight.
    """
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.sum(F.col("own") * F.col("size")).alias("due_size"))
    order = W.orderBy(F.col("source").asc_nulls_last())
    place = F.row_number().over(order) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (place % len(weights) + 1).cast("int"))
    per = per.withColumn("weight", weight)
    wanted = F.sum("source_size").over(W.partitionBy()) * F.lit(float(share))
    cap = F.col("source_size") * F.lit(float(most))
    filled = W.orderBy((F.col("source_size") / F.col("weight")).asc(), F.col("source").asc_nulls_last()).rowsBetween(W.unboundedPreceding, -1)
    per = per.select(
        "source", "source_size", "due_size", "weight", cap.alias("cap"), wanted.alias("wanted"),
        F.coalesce(F.sum(cap).over(filled), F.lit(0.0)).alias("cap_before"),
        (F.sum("weight").over(W.partitionBy()) - F.coalesce(F.sum("weight").over(filled), F.lit(0.0))).alias("weight_left"),
    )
    level = F.when(F.col("weight_left") > 0, (F.col("wanted") - F.col("cap_before")) / F.col("weight_left"))
    # the sources that fill up are the first in that order; the level is that of the first that doesn't, and later ones fall below it
    own = F.col("weight") * level
    full = own >= F.col("cap")
    rest = per.withColumn("level", F.when(~full, level)).withColumn("open", F.max("level").over(W.partitionBy()))
    return rest.select("source", "source_size", "due_size", F.least("cap", F.coalesce(F.col("weight") * F.col("open"), F.col("cap"))).alias("target"))


def pareto_rank(u: Column, pi: Column) -> Column:
    """Random odds over inclusion odds, folded into (0, 1) so that slices of it are alike in size."""
    q = (u / (1 - u)) / (pi / (1 - pi))
    return q / (1 + q)


def pareto_mix(documents: DataFrame, weights: Sequence[float] = WEIGHTS, share: float = SHARE, most: int = MOST_COPIES, seed: int = 7, weight_col: str | None = None, slices: int = 256, carry: bool = False) -> DataFrame:
    """One row per row of documents: doc_id, size, source_size, target, copies, taken, and with carry the struct row.

    weight_col: a column of positive numbers that makes documents of one source due more or fewer copies; a null
    counts as 1. Where it makes a document due more than `most` copies, it gets those. slices: parts of the rank
    that are summed apart; a few thousand suit a source of billions of documents.
    """
    own = F.lit(1.0) if weight_col is None else F.coalesce(F.col(f"`{weight_col}`").cast("double"), F.lit(1.0))
    row = [F.struct(*[F.col(f"`{c}`") for c in documents.columns]).alias("row")] if carry else []
    sized = documents.select("doc_id", "source", n_words(F.col("text")).alias("size"), F.xxhash64("text").alias("print"), own.alias("own"), *row)
    targets = source_targets(sized.select("source", "size", "own"), weights, share, most)
    targets = targets.select(F.col("source").alias("at_source"), "source_size", "target", "due_size")
    due = F.least(F.col("own") * F.col("target") / F.col("due_size"), F.lit(float(most)))
    ranked = (
        sized.join(targets, sized["source"].eqNullSafe(targets["at_source"]))
        .drop("at_source")
        .withColumn("due", F.when(F.col("due_size") > 0, due).otherwise(0.0))
        .withColumn("whole", F.floor("due"))
        .withColumn("pi", F.col("due") - F.col("whole"))
        .withColumn("rank", F.when((F.col("pi") > 0) & (F.col("size") > 0), pareto_rank(uniform(F.col("doc_id"), seed), F.col("pi"))))
        .withColumn("slice", F.when(F.col("rank").isNull(), slices + F.pmod(F.xxhash64("doc_id"), F.lit(slices))).otherwise(F.floor(F.col("rank") * slices)).cast("int"))
        .withColumn("more", F.when(F.col("rank").isNotNull(), F.col("size")).otherwise(0))
    )
    by_slice = ranked.groupBy("source", "slice").agg(F.sum("more").alias("words"), F.sum(F.col("whole") * F.col("size")).alias("sure"))
    before = W.partitionBy("source").orderBy("slice").rowsBetween(W.unboundedPreceding, -1)
    starts = by_slice.select(
        F.col("source").alias("at_source"), F.col("slice").alias("at_slice"),
        F.coalesce(F.sum("words").over(before), F.lit(0)).alias("start"),
        F.sum("sure").over(W.partitionBy("source")).alias("certain"),
    )
    within = W.partitionBy("source", "slice").orderBy("rank", "doc_id", "size", "print").rowsBetween(W.unboundedPreceding, 0)
    ended = ranked.withColumn("end", F.sum("more").over(within))
    placed = ended.join(starts, ended["source"].eqNullSafe(F.col("at_source")) & (ended["slice"] == F.col("at_slice")))
    middle = F.col("start") + F.col("end") - F.col("size") / 2.0
    extra = F.when(F.col("rank").isNotNull() & (middle <= F.col("target") - F.col("certain")), 1).otherwise(0)
    copies = (F.col("whole") + extra).cast("int")
    return placed.select("doc_id", "size", "source_size", "target", copies.alias("copies"), (copies * F.col("size")).cast("long").alias("taken"), *(["row"] if carry else []))


def mix_documents(documents: DataFrame, **options) -> DataFrame:
    """The mix itself: the rows of documents, each as often as it is taken."""
    mixed = pareto_mix(documents, carry=True, **options)
    return mixed.select(F.explode(F.expr("array_repeat(row, copies)")).alias("row")).select("row.*")


def op1_pareto_mix(spark, sf_dir: str) -> DataFrame:
    return pareto_mix(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("copies")


SQL = r"""
with sized as (
  select doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::bigint as size,
         (('0x' || substr(md5('7|' || coalesce(doc_id::varchar, 'null')), 1, 13))::bigint::double + 0.5) / 4503599627370496.0::double as u,
         coalesce(text, '') as tie
  from documents),
per as (
  select source, sum(size)::bigint as source_size,
         [5.0, 2.0, 1.0][((row_number() over (order by source asc nulls last) - 1) % 3 + 1)::int]::double as weight
  from sized group by source),
filling as (
  select *, 2.0::double * source_size as cap, (sum(source_size) over ())::double * 1.5::double as wanted,
         coalesce(sum(2.0::double * source_size) over w, 0)::double as cap_before,
         (sum(weight) over () - coalesce(sum(weight) over w, 0))::double as weight_left
  from per window w as (order by source_size / weight, source asc nulls last rows between unbounded preceding and 1 preceding)),
level as (
  select max((wanted - cap_before) / weight_left) filter (weight_left > 0 and weight * ((wanted - cap_before) / weight_left) < cap) as open from filling),
targets as (select source, source_size, least(cap, coalesce(weight * open, cap))::double as target from filling, level),
ranked as (
  select d.doc_id, d.source, d.size, t.source_size, t.target, d.u, d.tie,
         case when t.source_size > 0 then least(t.target / t.source_size::double, 2.0::double) else 0.0 end as due
  from sized d join targets t on d.source is not distinct from t.source),
odds as (
  select *, floor(due)::bigint as whole, due - floor(due) as pi,
         case when due - floor(due) > 0 and size > 0 then (u / (1 - u)) / ((due - floor(due)) / (1 - (due - floor(due)))) end as q from ranked),
placed as (
  select *, sum(case when q is not null then size else 0 end) over (partition by source order by q nulls last, doc_id, size, tie rows between unbounded preceding and current row) as ended,
         sum(whole * size) over (partition by source) as certain
  from odds)
select doc_id, size, source_size, target,
       ((whole + case when q is not null and ended - size / 2.0::double <= target - certain then 1 else 0 end) * size)::bigint as taken
from placed"""
