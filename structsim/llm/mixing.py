"""Mixing sources to target weights by Pareto order sampling with unequal inclusion odds."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from structsim.llm.store import BROADCAST_ROWS, materialize

#: Ranks are cut at this many even steps of the random number; only the step in which a
#: source's remaining words run out is sorted row by row.
STEPS = 4096
#: Words at which a document leans half as far towards an extra copy as it can, and the steps of that.
HALF, LEAN = 256, 1024


def word_count(text: str) -> Column:
    """Number of words; null has none.  Words are counted by their first characters."""
    return F.coalesce(F.regexp_count(F.col(text), F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def random_unit(*columns: Column, seed: int = 17) -> Column:
    """A number in (0, 1) from 52 bits of md5: any SQL engine gives the same."""
    text = F.concat_ws(":", F.lit(str(seed)), *[F.coalesce(c.cast("string"), F.lit("-")) for c in columns])
    return (F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long") + F.lit(0.5)) / F.lit(float(1 << 52))


def source_targets(sizes: DataFrame, cap: float = 3.0, weights: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """Target words of each source: (source, source_size, target).

    Sources in code point order, null last, weigh weights in turn and share all words.  No
    target is above cap times its source's size; the excess goes to the others by weight.
    The level at which targets stop growing comes from one pass over the sources sorted by
    the level that fills them, which equals repeated resharing.  The pass holds one row of some 60
    bytes for each source, in one task that sorts with spilling: the order of all sources is what
    the weights follow.
    """
    s = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    order = Window.orderBy(F.col("source").asc_nulls_last())
    n = len(weights)
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.row_number().over(order) - 1) % n + 1).cast("double")
    s = s.withColumn("weight", weight).withColumn("most", F.col("source_size") * F.lit(cap))
    s = s.withColumn("full_at", F.col("most") / F.col("weight"))
    up = Window.orderBy("full_at", F.col("source").asc_nulls_last())
    before = up.rowsBetween(Window.unboundedPreceding, -1)
    after = up.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    everything = Window.partitionBy()
    spare = F.sum("source_size").over(everything) - F.coalesce(F.sum("most").over(before), F.lit(0.0))
    s = s.withColumn("level_here", spare / F.sum("weight").over(after))
    level = F.min(F.when(F.col("level_here") <= F.col("full_at"), F.struct("full_at", "level_here"))).over(everything)
    s = s.withColumn("level", level["level_here"])
    target = F.when(F.col("full_at") <= F.col("level"), F.col("most")).otherwise(F.least("most", F.col("weight") * F.col("level")))
    return s.select("source", "source_size", F.coalesce(target, F.lit(0.0)).alias("target"))


def lean(size: Column) -> Column:
    """How strongly a size speaks for an extra copy, from 0 to 1023: longer documents first, with less and
    less difference.  Whole numbers, so that their sums do not depend on the order of rows."""
    return F.floor(size * LEAN / (size + HALF)).cast("long")


def inclusion(mean: Column, size: Column, average: Column) -> Column:
    """Inclusion odds of a document's extra copy, between mean squared and one less (1 - mean) squared.

    average is the source's mean of lean(), weighed by size; so the expected words of a source
    are mean times its size, exactly, whatever its documents' sizes.
    """
    return mean * (F.lit(1.0) + (F.lit(1.0) - mean) * (lean(size) - average) / F.lit(float(LEAN)))


def _ranked(mean: Column, size: Column, average: Column, u: Column) -> tuple[Column, Column]:
    """(rank, step): random odds over inclusion odds, and the even step of rank / (1 + rank) that it is in.
    Null for a source without a fraction: it ranks no document in."""
    odds = inclusion(mean, size, average)
    rank = F.when(mean > 0, pareto_rank(u, odds))
    return rank, F.floor(rank / (rank + F.lit(1.0)) * STEPS)


def _once(rows: DataFrame, **columns: Column) -> DataFrame:
    """rows with further columns that are worked out once a row.  They come from a generator, below which the
    optimizer does not move what uses them; a plain column would be worked out anew at each use in a filter."""
    return rows.select("*", F.inline(F.array(F.struct(*[c.alias(k) for k, c in columns.items()]))))


def pareto_rank(u: Column, odds: Column) -> Column:
    """Random odds over inclusion odds."""
    return u / (F.lit(1.0) - u) / (odds / (F.lit(1.0) - odds))


def mix_plan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", cap: float = 3.0, weights: tuple[int, ...] = (1, 2, 3), seed: int = 17) -> DataFrame:
    """What each source takes: (source, source_size, target, certain, mean, average, step, cut).

    A source whose target is r times its size takes floor(r) copies of each document for certain, and
    a sample of its documents once more.  Their inclusion odds are unequal: longer documents
    have higher ones, and odds times sizes add up to the words that are left.  Documents are ranked by
    random odds over inclusion odds; a source takes its lowest ranks until its remaining
    words are used up, the document at the border where that comes nearer.  Words are
    summed by source and step of the rank, and only the step that holds the border
    is sorted.  The plan has one row for each source, so it is applied without moving texts.

    Null text has size 0, null source is a source of its own, rows with equal id and size
    are taken alike, an empty table gives an empty plan.
    """
    rows = materialize(docs.select(F.col(id_col).cast("string").alias("id"), F.col(source_col).alias("source"), word_count(text_col).alias("size")))
    t = source_targets(rows, cap, weights)
    leaning = rows.groupBy(F.col("source").alias("s")).agg(F.sum(F.col("size") * lean(F.col("size"))).alias("leaning"))
    t = t.join(leaning, F.col("source").eqNullSafe(F.col("s"))).drop("s")
    known = F.col("source_size") > 0
    ratio = F.when(known, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    t = t.withColumn("certain", F.floor(ratio)).withColumn("mean", ratio - F.col("certain"))
    t = t.withColumn("average", F.when(known, F.col("leaning") / F.col("source_size")).otherwise(F.lit(0.0)))
    t = t.withColumn("left", F.col("target") - F.col("certain") * F.col("source_size")).drop("leaning")
    few = materialize(t)
    of = few.select(F.col("source").alias("s"), "mean", "average", "left")
    small = few.count() <= BROADCAST_ROWS
    met = rows.join(F.broadcast(of) if small else of, F.col("source").eqNullSafe(F.col("s")))
    rank, step = _ranked(F.col("mean"), F.col("size"), F.col("average"), random_unit(F.col("id"), F.col("size"), seed=seed))
    met = met.where("mean > 0").select("source", "id", "size", "left", rank.alias("rank"), step.alias("step"))
    steps = met.groupBy("source", "step", "left").agg(F.sum("size").alias("step_size"))
    ahead = Window.partitionBy("source").orderBy("step").rowsBetween(Window.unboundedPreceding, -1)
    steps = steps.withColumn("ahead", F.coalesce(F.sum("step_size").over(ahead), F.lit(0)))
    border = materialize(steps.where("ahead < left").groupBy(F.col("source").alias("s")).agg(F.max("step").alias("border"), F.max_by("ahead", "step").alias("ahead")))
    near = met.join(F.broadcast(border) if small else border, F.col("source").eqNullSafe(F.col("s")) & (F.col("step") == F.col("border")))
    inside = Window.partitionBy("source").orderBy("rank", "id", "size").rowsBetween(Window.unboundedPreceding, -1)
    used = F.col("ahead") + F.coalesce(F.sum("size").over(inside), F.lit(0))
    near = near.withColumn("used", used).where(F.col("used") + F.col("size") / 2 <= F.col("left"))
    cut = near.groupBy("source", "border").agg(F.max(F.struct("rank", "id", "size")).alias("cut"))
    cut = border.select("s", "border").join(cut.select(F.col("source").alias("s2"), "cut"), F.col("s").eqNullSafe(F.col("s2")), "left").drop("s2")
    plan = few.join(cut, F.col("source").eqNullSafe(F.col("s")), "left")
    return materialize(plan.select("source", "source_size", "target", "certain", "mean", "average", F.col("border").alias("step"), "cut"))


def copies(docs: DataFrame, plan: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: int = 17) -> DataFrame:
    """docs with the columns mix_size, mix_source_size, mix_target and mix_copies added.

    The plan must come from mix_plan() on these rows with the same seed.
    """
    few = plan.select(F.struct(*plan.columns).alias("_mix"))
    small = few.count() <= BROADCAST_ROWS
    rows = docs.join(F.broadcast(few) if small else few, F.col(source_col).eqNullSafe(F.col("_mix.source")))
    rows = _once(rows, mix_size=word_count(text_col))
    u = random_unit(F.col(id_col), F.col("mix_size"), seed=seed)
    rank, step = _ranked(F.col("_mix.mean"), F.col("mix_size"), F.col("_mix.average"), u)
    rows = _once(rows, _rank=rank, _step=step)
    key = F.struct(F.col("_rank").alias("rank"), F.col(id_col).cast("string").alias("id"), F.col("mix_size").alias("size"))
    more = (F.col("_step") < F.col("_mix.step")) | ((F.col("_step") == F.col("_mix.step")) & (key <= F.col("_mix.cut")))
    extra = F.when(F.coalesce(more, F.lit(False)), 1).otherwise(0)
    rows = rows.withColumns({"mix_source_size": F.col("_mix.source_size"), "mix_target": F.col("_mix.target"), "mix_copies": (F.col("_mix.certain") + extra).cast("long")})
    return rows.drop("_mix", "_rank", "_step")


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", **options) -> DataFrame:
    """The mixed corpus: each row of docs as often as the mix takes it."""
    plan = mix_plan(docs, id_col, text_col, source_col, **options)
    rows = copies(docs, plan, id_col, text_col, source_col, options.get("seed", 17)).where("mix_copies > 0")
    return rows.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("mix_copies").cast("int")))).select(*docs.columns)
