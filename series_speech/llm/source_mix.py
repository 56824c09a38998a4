"""Mixing sources to target weights by capped water-filling (DataFrame functions only).

Every source is to get a share of the words in proportion to its weight, but no
source is repeated more than `max_epochs` times: those that would be are
clamped there, and what they leave is dealt to the others by weight, again and
again until none is above. A source's target is then taken as whole
repetitions of all its documents and one seeded part of a repetition.

The part is found without sorting a source: documents are dealt into cells of a
seeded hash, cells are added up, and only the cell in which the part ends is
ordered. Words taken differ from the target by half a document at most.

Defined cases: a null source is a source of its own; null and empty texts have
size 0 and are taken 0 words; a source without words has target 0; repeated
rows count each by itself, with ties in the seeded order broken by size; an
empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import keep, words

CELL_BITS = 12
#: Rows of a plan (identifier and count) that may be broadcast.
BROADCAST_ROWS = 1_000_000
#: Bits of the seeded hash, 15 hexadecimal digits.
HASH_BITS = 60


def seeded_hash(doc_id: Column, seed: int) -> Column:
    """60 bits of an MD5 of seed and identifier, the same in any engine."""
    name = F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("")))
    return F.conv(F.substring(F.md5(name), 1, 15), 16, 10).cast("bigint")


def cyclic_weights(sizes: DataFrame, weights: Sequence[float]) -> DataFrame:
    """Sources of `sizes` in order of code points, null last, with the weights in turn."""
    order = Window.orderBy(F.col("source").asc_nulls_last())
    place = (F.row_number().over(order) - 1) % len(weights)
    at = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (place + 1).cast("int"))
    return sizes.withColumn("weight", at)


def water_fill(sources: DataFrame, budget: int | None, max_epochs: int) -> DataFrame:
    """`sources` (source, source_size, weight) with a double `target`.

    Each round looks at sums alone: rows stay where they are, and the driver
    sees the words left and the weight left. A round that clamps no source is
    the last. budget None: the words of all sources.
    """
    cap = F.col("source_size") * F.lit(max_epochs)
    level = None
    total = F.sum("source_size")
    if budget is None:
        budget = sources.agg(total.alias("t")).first()["t"] or 0
    clamped = F.lit(False)
    known = -1
    while True:
        out = sources.select(cap.alias("cap"), "weight", clamped.alias("full"))
        s = out.agg(
            F.coalesce(F.sum(F.when(F.col("full"), F.col("cap"))), F.lit(0)).alias("held"), F.sum(F.when(~F.col("full"), F.col("weight"))).alias("open"),
            F.count(F.when(F.col("full"), 1)).alias("n"),
        ).first()
        if s["n"] == known or not s["open"]:
            break
        known = s["n"]
        level = (budget - s["held"]) / s["open"]
        clamped = clamped | (F.lit(level) * F.col("weight") >= cap)
    share = F.lit(0.0) if level is None else F.lit(level) * F.col("weight")
    return sources.withColumn("target", F.when(clamped, cap.cast("double")).otherwise(share).cast("double"))


def mix_plan(docs: DataFrame, weights: Sequence[float] | DataFrame, max_epochs: int = 3, seed: int = 17, budget: int | None = None) -> DataFrame:
    """(doc_id, source, size, source_size, target, taken, repeats) for each document.

    weights: a table (source, weight), or a sequence dealt to the sources in turn.
    repeats: how many times the document is taken as a whole.
    """
    size = F.size(words(F.col("text"))).cast("bigint")
    narrow = docs.select("doc_id", "source", size.alias("size"), seeded_hash(F.col("doc_id"), seed).alias("h"))
    narrow = keep(narrow.withColumn("cell", F.shiftright("h", HASH_BITS - CELL_BITS).cast("int")), "mix-sizes")
    cells = keep(narrow.groupBy("source", "cell").agg(F.sum("size").alias("n")), "mix-cells")
    totals = cells.groupBy("source").agg(F.sum("n").alias("source_size"))
    if isinstance(weights, DataFrame):
        w = weights.select(F.col("source").alias("_source"), F.col("weight").cast("double").alias("weight"))
        totals = totals.join(w, totals["source"].eqNullSafe(w["_source"])).drop("_source")
    else:
        totals = cyclic_weights(totals, weights)
    targets = water_fill(keep(totals, "mix-sources"), budget, max_epochs)
    whole = F.floor(F.col("target") / F.greatest(F.col("source_size"), F.lit(1)))
    targets = targets.withColumn("whole", F.when(F.col("source_size") > 0, whole).otherwise(0).cast("bigint"))
    targets = targets.withColumn("part", F.col("target") - F.col("whole") * F.col("source_size"))
    run = Window.partitionBy("c.source").orderBy("c.cell").rowsBetween(Window.unboundedPreceding, -1)
    before = F.coalesce(F.sum("c.n").over(run), F.lit(0))
    edge = (
        cells.alias("c").join(targets.alias("t"), F.col("c.source").eqNullSafe(F.col("t.source")))
        .select("c.source", "c.cell", "c.n", "t.part", before.alias("before"))
        .where((F.col("before") <= F.col("part")) & (F.col("part") < F.col("before") + F.col("n")))
        .groupBy("source").agg(F.min("cell").alias("edge"), F.min_by("before", "cell").alias("before"))
    )
    edges = keep(
        targets.alias("t").join(edge.alias("e"), F.col("t.source").eqNullSafe(F.col("e.source")), "left")
        .select(F.col("t.source").alias("_source"), "source_size", "target", "whole", "part", F.coalesce("edge", F.lit(1 << CELL_BITS)).alias("edge"), F.coalesce("before", F.lit(0)).alias("before")),
        "mix-edges",
    )
    both = narrow.join(edges, narrow["source"].eqNullSafe(edges["_source"]))
    at_edge = both.where(F.col("cell") == F.col("edge"))
    inside = Window.partitionBy("source").orderBy("h", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    reached = F.col("before") + F.coalesce(F.sum("size").over(inside), F.lit(0)) + F.col("size") / 2
    columns = ["doc_id", "source", "size", "source_size", "target", "whole"]
    first = at_edge.select(*columns, (reached <= F.col("part")).cast("bigint").alias("more"))
    rest = both.where(F.col("cell") != F.col("edge")).select(*columns, (F.col("cell") < F.col("edge")).cast("bigint").alias("more"))
    repeats = F.col("whole") + F.col("more")
    return rest.unionByName(first).select(
        "doc_id", "source", "size", "source_size", "target", (repeats * F.col("size")).alias("taken"), repeats.alias("repeats"),
    )


def mix_stage(docs: DataFrame, weights: Sequence[float] | DataFrame, max_epochs: int = 3, seed: int = 17) -> DataFrame:
    """docs, each row as many times as the mix takes it. Texts move only if the
    plan is too large to be sent to them, or identifiers repeat."""
    plan = keep(mix_plan(docs, weights, max_epochs, seed), "mix-plan")
    each = F.explode(F.sequence(F.lit(1), F.col("repeats").cast("int")))
    if plan.groupBy("doc_id").count().where("count > 1").limit(1).count() == 0:
        taken = plan.where(F.col("repeats") > 0).select(F.col("doc_id").alias("_d"), "repeats")
        taken = F.broadcast(taken) if taken.count() <= BROADCAST_ROWS else taken
        both = docs.join(taken, docs["doc_id"].eqNullSafe(F.col("_d")))
        return both.select(*[docs[c] for c in docs.columns], each.alias("_copy")).drop("_copy")
    plan = plan.where(F.col("repeats") > 0)
    # rows with equal identifier, source and size are dealt to each other in turn
    key = ["doc_id", "source", "size"]
    turn = Window.partitionBy(*key)
    plan = plan.select(*key, "repeats", F.row_number().over(turn.orderBy(F.col("repeats").desc())).alias("_turn"))
    sized = docs.withColumn("_size", F.size(words(F.col("text"))).cast("bigint"))
    own = Window.partitionBy("doc_id", "source", "_size").orderBy(F.xxhash64(*[F.col(c).cast("string") for c in docs.columns]))
    sized = sized.withColumn("_place", F.row_number().over(own))
    p = plan.select(F.col("doc_id").alias("_d"), F.col("source").alias("_s"), F.col("size").alias("_n"), "_turn", "repeats")
    same = sized["doc_id"].eqNullSafe(p["_d"]) & sized["source"].eqNullSafe(p["_s"]) & (sized["_size"] == p["_n"]) & (sized["_place"] == p["_turn"])
    taken = sized.join(p, same)
    return taken.select(*[taken[c] for c in docs.columns], each.alias("_copy")).drop("_copy")
