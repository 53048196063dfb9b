"""Mixing sources to target weights by entropy balancing, in DataFrame functions only.

Targets: each source gets its weight's share of all words, at most `most` times what it has; what is over is shared again by weight.
Rates: the word-measured relative entropy to the corpus is minimised under one word-total constraint per source, so a document's rate is
exp(lambda of its source), capped. The convex dual is solved by Newton steps; each step sums gradient and curvature over all
(source, size) classes where they lie.
Copies: rates are rounded so that a source's words stay near its target: along falling size the running sum of rates is rounded,
and what is still missing or over is made up with small documents. Within a class, documents are taken in the order of a hash of their id.

Defined cases: null or empty text has size 0 and joins its source's mix at no cost; a null source is a source of its own, last; rows with equal
ids share their decision; an empty table gives no rows; other columns are kept by `mixed` and not read otherwise.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import stage

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5.0, 2.0, 1.0)
MOST = 3
#: Rows of one class that are ranked together.
CLASS_PART = 512
#: Classes up to this number are sent to all tasks; more are joined by a shuffle.
BROADCAST_CLASSES = 100_000


def word_count(text: str = "text") -> Column:
    return F.coalesce(F.regexp_count(F.col(text).cast("string"), F.lit(WORD)), F.lit(0)).cast("bigint")


def source_key(source: str = "source") -> Column:
    return F.coalesce(F.concat(F.lit("v"), F.col(source).cast("string")), F.lit(""))


def source_targets(classes: DataFrame, weights: tuple = WEIGHTS, most: float = MOST) -> DataFrame:
    """(key, source_size, target) from (key, size, n). One row per source is all that is ordered in one task."""
    per = classes.groupBy("key").agg(F.sum(F.col("size") * F.col("n")).cast("bigint").alias("source_size"))
    place = F.row_number().over(Window.orderBy((F.col("key") == "").cast("int"), "key")) - 1
    per = per.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), F.pmod(place, F.lit(len(weights))).cast("int") + 1)).withColumn("room", F.col("source_size") * F.lit(float(most)))
    everything = Window.partitionBy()
    order = Window.orderBy(F.col("room") / F.col("weight"), "key").rowsBetween(Window.unboundedPreceding, -1)
    level = (F.sum(F.col("source_size").cast("double")).over(everything) - F.coalesce(F.sum("room").over(order), F.lit(0.0))) / (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(order), F.lit(0.0)))
    per = per.withColumn("level", level)
    below = F.min(F.when(F.col("room") >= F.col("level") * F.col("weight") * (1 - 1e-12), F.struct(F.col("room") / F.col("weight"), "key", "level"))).over(everything)["level"]
    return per.withColumn("below", below).select("key", "source_size", F.least("room", F.coalesce(F.col("below") * F.col("weight"), "room")).alias("target"))


def solved_rates(classes: DataFrame, targets: DataFrame, most: float = MOST, tolerance: float = 1e-10, steps: int = 60) -> DataFrame:
    """(key, source_size, target, rate): Newton on the dual; a source at its limit has the limit as rate. Only the largest relative gap comes to the driver."""
    full = F.col("target") >= F.col("source_size") * most * (1 - 1e-12)
    state = stage(targets.withColumn("dual", F.when(full, F.log(F.lit(float(most)))).otherwise(F.lit(0.0))).withColumn("fixed", full | (F.col("source_size") == 0)), "mix-state")
    for _ in range(steps):
        at = classes.join(state.select("key", "dual"), "key").groupBy("key").agg(F.sum(F.col("n") * F.col("size") * F.exp("dual")).alias("mass"))  # the gradient's sum and the curvature are one here
        step = state.join(at, "key").withColumn("gap", F.when(F.col("fixed"), F.lit(0.0)).otherwise((F.col("mass") - F.col("target")) / F.col("mass")))
        state = stage(step.select("key", "source_size", "target", "fixed", F.when(F.col("fixed"), F.col("dual")).otherwise(F.col("dual") - F.col("gap")).alias("dual"), "gap"), "mix-state")
        worst = state.agg(F.max(F.abs("gap"))).first()[0]
        if worst is None or worst < tolerance:
            break
    else:
        raise RuntimeError("the dual did not settle")
    return state.select("key", "source_size", "target", F.least(F.exp("dual"), F.lit(float(most))).alias("rate"))


def copy_plan(sizes: DataFrame, weights: tuple = WEIGHTS, most: int = MOST) -> DataFrame:
    """Per class (key, size): copies that all its documents get, and the hash up to which documents get one more. sizes: (doc_id, key, size)."""
    classes = stage(sizes.groupBy("key", "size").agg(F.count("*").alias("n")), "mix-classes")
    rates = solved_rates(classes, source_targets(classes, weights, most), most)
    # a rate a hair under a whole number is that number
    whole = F.floor(F.col("rate") + 1e-9)
    each = classes.join(rates, "key").withColumn("base", whole).withColumn("part", F.greatest(F.col("rate") - whole, F.lit(0.0)))
    falling = Window.partitionBy("key").orderBy(F.desc("size")).rowsBetween(Window.unboundedPreceding, 0)
    upto = F.sum("n").over(falling)
    each = each.withColumn("upto", upto).withColumn("extra", F.floor(F.col("part") * F.col("upto") + 0.5) - F.floor(F.col("part") * (F.col("upto") - F.col("n")) + 0.5))
    taken = F.sum((F.col("base") * F.col("n") + F.col("extra")) * F.col("size")).over(Window.partitionBy("key"))
    each = each.withColumn("missing", F.round(F.col("target") - taken).cast("bigint"))
    # documents of a class that can still move towards the target
    movable = F.when(F.col("part") == 0, F.lit(0)).when(F.col("missing") > 0, F.col("n") - F.col("extra")).otherwise(F.col("extra"))
    each = each.withColumn("movable", F.when(F.col("size") > 0, movable).otherwise(F.lit(0)))
    rising = Window.partitionBy("key").orderBy("size").rowsBetween(Window.unboundedPreceding, -1)
    left = F.abs("missing") - F.coalesce(F.sum(F.col("movable") * F.col("size")).over(rising), F.lit(0))
    moved = F.when(F.col("movable") > 0, F.greatest(F.lit(0), F.least(F.col("movable"), F.floor((left + F.floor(F.col("size") / 2)) / F.col("size"))))).otherwise(F.lit(0))
    each = each.withColumn("extra", (F.col("extra") + F.signum("missing") * moved).cast("bigint"))
    each = stage(each.select("key", "size", "n", "source_size", "target", "rate", F.col("base").cast("bigint").alias("base"), "extra"), "mix-plan")
    some = each.where("extra > 0 and extra < n").select("key", "size", "extra", F.ceil(F.col("n") / CLASS_PART).alias("parts"))
    mark = F.xxhash64("doc_id")
    ranked = sizes.join(some, ["key", "size"]).withColumn("mark", mark).withColumn("part", F.pmod(F.shiftrightunsigned("mark", 1), F.col("parts")))
    before = ranked.where("parts > 1").groupBy("key", "size", "part").agg(F.count("*").alias("c"))
    before = before.withColumn("before", F.coalesce(F.sum("c").over(Window.partitionBy("key", "size").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("c")
    place = F.row_number().over(Window.partitionBy("key", "size", "part").orderBy("mark", "doc_id"))
    ranked = ranked.withColumn("place", place).join(before, ["key", "size", "part"], "left").where(F.col("place") + F.coalesce("before", F.lit(0)) == F.col("extra"))
    cuts = ranked.select("key", "size", F.col("part").alias("cut_part"), F.col("mark").alias("cut"), "parts")
    return each.join(cuts, ["key", "size"], "left")


def with_copies(rows: DataFrame, plan: DataFrame) -> DataFrame:
    """rows: any with doc_id, key, size. Adds source_size, target, rate, copies."""
    mark = F.xxhash64("doc_id")
    part = F.pmod(F.shiftrightunsigned(mark, 1), F.col("parts"))
    more = F.when(F.col("extra") <= 0, F.lit(0)).when(F.col("extra") >= F.col("n"), F.lit(1)).when((part < F.col("cut_part")) | ((part == F.col("cut_part")) & (mark <= F.col("cut"))), F.lit(1)).otherwise(F.lit(0))
    if plan.count() <= BROADCAST_CLASSES:
        plan = F.broadcast(plan)
    return rows.join(plan, ["key", "size"]).withColumn("copies", (F.col("base") + more).cast("bigint"))


def mix(docs: DataFrame, weights: tuple = WEIGHTS, most: int = MOST, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """Per row: doc_id, size, source_size, target, taken, rate, copies."""
    sizes = stage(docs.select(F.col(id_col).alias("doc_id"), source_key(source_col).alias("key"), word_count(text_col).alias("size")), "mix-sizes")
    out = with_copies(sizes, stage(copy_plan(sizes, weights, most), "mix-cuts"))
    return out.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"), "rate", "copies")


def mixed(docs: DataFrame, weights: tuple = WEIGHTS, most: int = MOST, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The mix itself: each row as often as it is copied, with the columns of docs."""
    keyed = docs.select(F.struct(*docs.columns).alias("row"), F.col(id_col).alias("doc_id"), source_key(source_col).alias("key"), word_count(text_col).alias("size"))
    sizes = stage(keyed.select("doc_id", "key", "size"), "mix-sizes")
    plan = stage(copy_plan(sizes, weights, most), "mix-cuts")
    chosen = with_copies(keyed, plan).where("copies > 0")
    return chosen.select("row", F.explode(F.sequence(F.lit(1), F.col("copies"))).alias("copy")).select("row.*")
