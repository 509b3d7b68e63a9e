"""Mixing sources to target weights: Efraimidis-Spirakis sampling to token budgets.

Each source gets a share of the budget by its weight, no more than ``MOST_EPOCHS`` times its own
size; what a full source can't take goes to the others by weight. A source's target is met by whole
epochs first and then by a fraction of one: documents in ascending order of the exponential key
``-ln(u) / quality``, where ``u`` comes from a hash of the id, up to the token budget. A document
that crosses the budget is taken if at least half of it is inside.

The keys of a source are cut into ``SLOTS`` slots whose sizes are summed first. Only the slot in
which the budget ends is sorted, so a source with a third of all rows needs no task of its own.

Edge cases: a null or blank text has size 0 and is taken 0 times; a null source is a source of its
own, the last; a source of size 0 has target 0; rows that repeat an id have equal keys and are
ordered by a hash of their text; exact repeats of a row share a place and are taken together or not.
An empty table gives no rows. A kept column named like a made one gives way to it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphsel.llm.columns import named
from graphsel.runtime import materialize, table

#: Weights of the sources in order, budget against all sizes, epochs of a source.
WEIGHTS = (3.0, 1.0, 2.0)
BUDGET = 1.5
MOST_EPOCHS = 2.0
SLOTS = 4096
SEED = "mix"


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def quality(text: Column) -> Column:
    """Weight of a document: the share of its characters that are letters or blanks, between 0.05 and 1."""
    n = F.length(text)
    other = F.regexp_count(text, F.lit(r"[^\p{L}\s]"))
    return F.when(n > 0, F.greatest(F.lit(0.05), 1 - other / n)).otherwise(F.lit(0.05))


def targets(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS, budget: float = BUDGET, epochs: float = MOST_EPOCHS) -> DataFrame:
    """``sizes(source, source_size)`` with ``target``; one row per source, so one task holds it.

    Sources fill up in the order of what they can take per weight. With the first j of them full,
    the others stand at (budget - what the full take) / (weight of the others); the level is that of
    the first j at which the next source is not yet full.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    cycle = F.array(*[F.lit(w) for w in weights])
    fill = Window.orderBy((F.col("most") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    before = fill.rowsBetween(Window.unboundedPreceding, -1)
    out = (
        sizes.withColumn("weight", F.get(cycle, (F.row_number().over(by_name) - 1) % len(weights)))
        .withColumn("most", F.col("source_size") * F.lit(epochs))
        .withColumn("all_size", F.sum("source_size").over(Window.partitionBy()))
        .withColumn("all_weight", F.sum("weight").over(Window.partitionBy()))
        .withColumn("taken_before", F.coalesce(F.sum("most").over(before), F.lit(0.0)))
        .withColumn("weight_before", F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
        .withColumn("level", (F.col("all_size") * F.lit(budget) - F.col("taken_before")) / (F.col("all_weight") - F.col("weight_before")))
        .withColumn("open", F.when(F.col("level") * F.col("weight") <= F.col("most"), F.col("level")))
        .withColumn("final", F.first("open", ignorenulls=True).over(fill.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    )
    return out.select("source", "source_size", F.least("most", F.coalesce(F.col("final") * F.col("weight"), F.col("most"))).alias("target"))


def mix(docs: DataFrame, size: Column, weight: Column, doc_id: str = "doc_id", source: str = "source", tie: str = "text", keep: list[str] | None = None) -> DataFrame:
    """One row per row of ``docs``: its kept columns (all by default) and ``mix_size``, ``mix_source_size``, ``mix_target``, ``mix_taken``, ``mix_times``."""
    keep = docs.columns if keep is None else keep
    u = (F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(SEED), F.col(doc_id).cast("string")).cast("binary")), 1, 13), 16, 10).cast("double") + 1) / F.lit(2.0**52)
    own = [F.col(source).alias("mix_source"), F.col(doc_id).alias("mix_id"), F.xxhash64(F.col(tie)).alias("mix_tie")]
    kept = F.struct(F.lit(0).alias("_0"), *[named(c).alias(f"c{k}") for k, c in enumerate(keep)]).alias("mix_keep")
    scored = docs.select(kept, *own, size.alias("mix_size"), (-F.log(u) / weight).alias("mix_key"))
    scored = materialize(scored.withColumn("mix_slot", F.floor(F.lit(float(SLOTS)) * F.col("mix_key") / (1 + F.col("mix_key"))).cast("int")), "mix-scored")

    slots = scored.groupBy(F.col("mix_source").alias("source"), F.col("mix_slot").alias("slot")).agg(F.sum("mix_size").alias("slot_size"))
    earlier = Window.partitionBy("source").orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)
    slots = slots.withColumn("before", F.coalesce(F.sum("slot_size").over(earlier), F.lit(0)))
    goal = targets(scored.groupBy(F.col("mix_source").alias("source")).agg(F.sum("mix_size").alias("source_size")))
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    goal = goal.withColumn("epochs", whole).withColumn("rest", F.col("target") - F.col("epochs") * F.col("source_size"))
    ends = slots.alias("s").join(goal.alias("g"), F.col("s.source").eqNullSafe(F.col("g.source")))
    ends = ends.where((F.col("before") <= F.col("rest")) & (F.col("rest") < F.col("before") + F.col("slot_size")))
    ends = ends.select("g.source", F.col("s.slot").alias("end_slot"), (F.col("rest") - F.col("before")).alias("left"))
    plan = goal.alias("g").join(ends.alias("e"), F.col("g.source").eqNullSafe(F.col("e.source")), "left")
    columns = ["g.source", "source_size", "target", "epochs", "end_slot", "left"]
    plan = materialize(plan.select(*[F.col(c).alias(f"plan_{c.removeprefix('g.')}") for c in columns]), "mix-plan")

    rows = scored.join(plan, F.col("mix_source").eqNullSafe(F.col("plan_source")), "left")
    at_end = F.coalesce(F.col("mix_slot") == F.col("plan_end_slot"), F.lit(False))
    inside = Window.partitionBy("mix_source", "mix_slot").orderBy("mix_key", "mix_id", "mix_tie").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    last_slot = rows.where(at_end).withColumn("mix_picked", F.sum("mix_size").over(inside) - F.col("mix_size") / 2 <= F.col("plan_left"))
    others = rows.where(~at_end).withColumn("mix_picked", F.coalesce(F.col("mix_slot") < F.col("plan_end_slot"), F.lit(False)))
    times = F.when(F.col("mix_size") > 0, F.col("plan_epochs") + F.col("mix_picked").cast("long")).otherwise(F.lit(0).cast("long"))
    out = others.unionByName(last_slot).withColumn("mix_times", times)
    made = {"mix_size": F.col("mix_size"), "mix_source_size": F.col("plan_source_size"), "mix_target": F.col("plan_target"), "mix_taken": F.col("mix_times") * F.col("mix_size"), "mix_times": F.col("mix_times")}
    return out.select(*[F.col("mix_keep").getField(f"c{k}").alias(c) for k, c in enumerate(keep) if c.lower() not in made], *[c.alias(n) for n, c in made.items()])


def op4_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    text = F.coalesce("text", F.lit(""))
    names = ["size", "source_size", "target", "taken"]
    return mix(docs, n_words(text), quality(text), keep=["doc_id"]).select("doc_id", *[F.col(f"mix_{n}").alias(n) for n in names])
