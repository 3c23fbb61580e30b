"""Mixing sources to target weights with hash-threshold histograms (native).

Every document gets a 48-bit hash of its id.  A source whose target is ``k + f`` times its size takes
all its documents ``k`` times and those with a hash below a threshold once more.  The threshold is found
without sorting documents: sizes are summed by (source, hash bucket), the bucket in which the running sum
crosses the budget is the boundary bucket, and only that bucket is refined with the next hash digits.
Thresholds of nested budgets are nested, so a smaller mix is a subset of a larger one.

What the threshold leaves of a budget (less than the document at the boundary) is offered, in
``fill_rounds`` further rounds of the same search, to documents behind the threshold that still fit.

Edge cases: null text has size 0; a null source is a source of its own and comes last; a null id hashes
like the text "null"; rows that repeat an id share its fate; an empty table gives an empty result; other
columns are ignored by :func:`mix_sizes` and kept by :func:`take_documents`.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..storage import broadcast_if_small, materialize

HASH_BITS = 48
LEVEL_BITS = 12


def words_in(text: Column) -> Column:
    """Number of runs of characters other than ASCII white space; null counts 0."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def id_hash(key: Column) -> Column:
    """48 uniform bits of the id, the same on every run and in any engine that has MD5."""
    digest = F.md5(F.coalesce(key.cast("string"), F.lit("null")).cast("binary"))
    return F.conv(F.substring(digest, 1, HASH_BITS // 4), 16, 10).cast("long")


def source_key(source: Column) -> Column:
    """A non-null join key in which a null source differs from every text."""
    return F.when(source.isNull(), F.lit("0")).otherwise(F.concat(F.lit("1"), source.cast("string")))


def source_targets(sized: DataFrame, weights: tuple[float, ...] = (1, 2, 3), cap: float = 3.0, share: float = 1.0) -> DataFrame:
    """One row per source: its size and its target.

    Sources in code-point order (null last) take ``weights`` in turn and share ``share`` of all sizes by
    weight; a target stops at ``cap`` times its source's size and the excess is shared again by weight.
    The fixed point of that resharing is found in one pass: in order of cap per weight a source is capped
    as long as the level that the others would reach lies above its own cap.  The table has one row per
    source, so its windows run over pre-aggregated rows only.
    """
    per = sized.groupBy("sk", "source").agg(F.sum("size").alias("source_size"))
    order = Window.orderBy(F.col("source").asc_nulls_last())
    turn = (F.row_number().over(order) - 1) % len(weights)
    per = per.withColumn("w", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (turn + 1).cast("int")))
    per = per.withColumn("most", F.col("source_size") * F.lit(float(cap)))
    everything = Window.partitionBy()
    before = Window.orderBy(F.col("most") / F.col("w"), F.col("source").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    none = F.lit(0.0)
    level = (F.sum("source_size").over(everything) * F.lit(float(share)) - F.coalesce(F.sum("most").over(before), none)) / (F.sum("w").over(everything) - F.coalesce(F.sum("w").over(before), none))
    per = per.withColumn("total", F.sum("source_size").over(everything) * F.lit(float(share))).withColumn("capped", F.col("most") / F.col("w") < level)
    held = F.sum(F.when(F.col("capped"), F.col("most")).otherwise(none)).over(everything)
    free = F.sum(F.when(F.col("capped"), none).otherwise(F.col("w"))).over(everything)
    target = F.when(F.col("capped"), F.col("most")).otherwise(F.col("w") * (F.col("total") - held) / free)
    return per.select("sk", "source", "source_size", target.alias("target"))


@dataclass
class MixPlan:
    """Per source: whole passes, and one (threshold, largest size) pair for each round of the fractional pass."""

    table: DataFrame
    rounds: int

    def once_more(self, size: Column, h: Column) -> Column:
        hit = F.lit(False)
        for r in range(self.rounds):
            fits = size <= F.col(f"room{r}") if r else F.lit(True)
            hit = hit | (fits & (h < F.col(f"cut{r}")))
        return hit

    def times(self, size: Column, h: Column) -> Column:
        return (F.col("passes") + self.once_more(size, h).cast("long")).cast("long")


def _threshold(pool: DataFrame, budgets: DataFrame, label: str) -> DataFrame:
    """Largest 48-bit threshold per source whose documents' sizes stay within ``budget``.

    pool: sk, size, h.  budgets: sk, budget.  Returns sk, cut, used.
    """
    levels = HASH_BITS // LEVEL_BITS
    state = budgets.select("sk", "budget", F.lit(0).cast("long").alias("prefix"), F.lit(0).cast("long").alias("used"), F.lit(False).alias("all_in"))
    for level in range(levels):
        shift = HASH_BITS - LEVEL_BITS * (level + 1)
        bucket = F.shiftright("h", shift)
        if level == 1:  # all that is left to look at lies in the boundary buckets
            pool = materialize(pool.join(broadcast_if_small(state.filter(~F.col("all_in")).select("sk", "prefix")), "sk").filter(F.shiftright("h", shift + LEVEL_BITS) == F.col("prefix")).select("sk", "size", "h"), f"{label}-edge")
        elif level > 1:
            pool = pool.join(broadcast_if_small(state.filter(~F.col("all_in")).select("sk", "prefix")), "sk").filter(F.shiftright("h", shift + LEVEL_BITS) == F.col("prefix")).select("sk", "size", "h")
        histogram = pool.groupBy("sk", bucket.alias("bucket")).agg(F.sum("size").alias("mass"))
        through = F.sum("mass").over(Window.partitionBy("sk").orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0))
        over = F.col("so_far") + F.col("through") > F.col("budget")
        crossing = histogram.withColumn("through", through).join(state.select("sk", "budget", F.col("used").alias("so_far")), "sk").groupBy("sk").agg(
            # ``through`` never falls, so the smallest bucket over the budget also has the smallest mass before it
            F.min(F.when(over, F.col("bucket"))).alias("bucket"),
            F.min(F.when(over, F.col("so_far") + F.col("through") - F.col("mass"))).alias("mass_before"),
            F.sum("mass").alias("mass"),
        )
        whole = F.col("all_in") | F.col("bucket").isNull()
        state = state.join(crossing, "sk", "left").select(
            "sk", "budget",
            F.when(whole, F.shiftleft(F.lit(1).cast("long"), HASH_BITS - shift)).otherwise(F.col("bucket")).alias("prefix"),
            F.when(F.col("all_in"), F.col("used")).when(whole, F.col("used") + F.coalesce("mass", F.lit(0))).otherwise(F.col("mass_before")).alias("used"),
            whole.alias("all_in"),
        )
        state = materialize(state, f"{label}-state")
    return state.select("sk", F.col("prefix").alias("cut"), "used")


def plan_mix(sized: DataFrame, targets: DataFrame, fill_rounds: int = 2) -> MixPlan:
    """sized: sk, size, h (written once).  targets: from :func:`source_targets`."""
    base = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    plan = targets.withColumn("passes", base).withColumn("budget", F.greatest(F.lit(0), F.floor(F.col("target") - F.col("passes") * F.col("source_size"))).cast("long"))
    for r in range(fill_rounds + 1):
        pool = sized.select("sk", "size", "h")
        if r:
            pool = pool.join(broadcast_if_small(plan.select("sk", F.col(f"cut{r - 1}").alias("from"), F.col("budget").alias("most"))), "sk").filter((F.col("h") >= F.col("from")) & (F.col("size") <= F.col("most"))).select("sk", "size", "h")
        cut = _threshold(pool, plan.select("sk", "budget"), f"mix{r}")
        room = plan.select("sk", F.col("budget").alias(f"room{r}"))
        plan = plan.join(room, "sk").join(cut, "sk").withColumn(f"cut{r}", F.col("cut")).withColumn("left", F.col("budget") - F.col("used"))
        # a source that took all its pool has nothing left to offer in the next round
        plan = materialize(plan.drop("budget", "cut", "used").withColumnRenamed("left", "budget"), f"mix{r}-plan")
    return MixPlan(plan, fill_rounds + 1)


def _sized(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", "source", words_in(F.col("text")).alias("size"), id_hash(F.col("doc_id")).alias("h"), source_key(F.col("source")).alias("sk"))


def mix_sizes(docs: DataFrame, weights: tuple[float, ...] = (1, 2, 3), cap: float = 3.0, fill_rounds: int = 2) -> DataFrame:
    """Per document: doc_id, source, size, source_size, target, taken (words the mix takes, repeats counted)."""
    sized = materialize(_sized(docs), "mix-sizes")
    plan = plan_mix(sized, materialize(source_targets(sized, weights, cap), "mix-targets"), fill_rounds)
    joined = sized.join(broadcast_if_small(plan.table.drop("source")), "sk")
    return joined.select("doc_id", "source", "size", "source_size", "target", (F.col("size") * plan.times(F.col("size"), F.col("h"))).alias("taken"))


def take_documents(docs: DataFrame, weights: tuple[float, ...] = (1, 2, 3), cap: float = 3.0, fill_rounds: int = 2) -> DataFrame:
    """The mix itself: each document as often as it is taken, with the columns of ``docs``."""
    sized = materialize(_sized(docs), "mix-sizes")
    plan = plan_mix(sized, materialize(source_targets(sized, weights, cap), "mix-targets"), fill_rounds)
    table = broadcast_if_small(plan.table.select(F.col("sk").alias("_sk"), "passes", *[c for r in range(plan.rounds) for c in (f"cut{r}", f"room{r}")]))
    named = docs.withColumns({"_size": words_in(F.col("text")), "_h": id_hash(F.col("doc_id")), "_sk": source_key(F.col("source"))})
    times = named.join(table, "_sk").withColumn("_times", plan.times(F.col("_size"), F.col("_h")).cast("int"))
    return times.filter(F.col("_times") > 0).withColumn("_copy", F.explode(F.array_repeat(F.lit(0), F.col("_times")))).select(*docs.columns)
