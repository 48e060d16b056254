"""Mixing sources to target weights with Efraimidis-Spirakis keys.

Sources, ordered by code point with null last, weigh 5, 2, 1, repeating, and share
``share_pct`` per cent of all words; no source is asked for more than ``max_epochs`` times
what it has, and what that cuts off is shared again by weight. Whole epochs come first. What
is left is drawn without replacement: a document's key is Exp(1) / quality weight, taken in
ascending order until the budget is met; the draw is a hash of the id and a seed, so reruns
agree.

No source is ever sorted as a whole. ``1 - exp(-key)`` lies in [0, 1), and is cut into
``CELLS`` cells; words are summed by (source, cell), prefix sums over blocks of cells and then
over the cells of one block name the cell in which the budget ends, and only that cell is sorted. A hot source costs as many cells as a
small one. One row a source says where the draw ends; rows then decide by themselves.

Defined cases: null text has size 0 and is never taken; null sources are one source; null ids
share one draw. Rows that repeat an id share its key: they are taken or left together, except that
the word budget may end at each of them. Empty tables give empty results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from corpuslab.storage import fresh, stage

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5, 2, 1)
CELLS = 65536
BLOCK = 256  # cells whose sums are summed first, so that no window holds more rows a source
BROADCAST_SOURCES = 50_000


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def quality_weight(text: Column) -> Column:
    """1 to 10, by the share of letters among the characters."""
    letters = F.length(F.regexp_replace(text, r"[^\p{L}]+", ""))
    return F.coalesce(F.when(F.length(text) > 0, F.lit(1) + F.floor(9 * letters / F.length(text))), F.lit(1)).cast("long")


def draw(id_col: Column, seed: int) -> Column:
    """Uniform in (0, 1), from 52 bits of an MD5."""
    bits = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(id_col.cast("string"), F.lit("null")))), 1, 13), 16, 10)
    return (bits.cast("double") + 0.5) / float(1 << 52)


def _measured(docs: DataFrame, id_col: str, text_col: str, source_col: str, seed: int) -> DataFrame:
    return docs.select(
        F.col(id_col).cast("long").alias("doc_id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size"), (-F.log(draw(F.col(id_col), seed)) / quality_weight(F.col(text_col))).alias("key")
    )


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, share_pct: int = 150, max_epochs: int = 2) -> DataFrame:
    """sizes: (source, source_size), a row a source. Adds weight and target.

    Sharing the excess again and again ends where each target is the smaller of its cap and
    level x weight, so the level is found at once: with sources by cap / weight, it is the
    first, and the highest, at which those beyond can take all that the capped ones leave.
    """
    pick = F.element_at(F.array(*[F.lit(w) for w in weights]), (F.pmod(F.col("_n") - 1, F.lit(len(weights))) + 1).cast("int"))
    by_name = Window.orderBy(F.col("source").isNull(), "source")
    by_cap = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").isNull(), "source")
    everything = Window.partitionBy()
    before = by_cap.rowsBetween(Window.unboundedPreceding, -1)
    level = (share_pct * F.sum("source_size").over(everything) - 100 * F.coalesce(F.sum("cap").over(before), F.lit(0))) / (100 * (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0))))
    ranked = sizes.withColumn("_n", F.row_number().over(by_name)).withColumn("weight", pick).withColumn("cap", max_epochs * F.col("source_size")).withColumn("_level", level)
    fits = F.when(F.col("_level") * F.col("weight") <= F.col("cap"), F.col("_level"))
    return ranked.withColumn("_level", F.max(fits).over(everything)).select(
        "source", "source_size", "weight", F.least(F.col("cap").cast("double"), F.coalesce(F.col("_level") * F.col("weight"), F.col("cap").cast("double"))).alias("target")
    )


def _where_it_ends(sums: DataFrame, budgets: DataFrame) -> DataFrame:
    """sums: (source, at, words); budgets: (_s, budget, base). (_s, _at, before, budget) of the place at
    which base and the words before it stay below the budget, and its own reach it."""
    before = Window.partitionBy("source").orderBy("at").rowsBetween(Window.unboundedPreceding, -1)
    so_far = sums.withColumn("own", F.coalesce(F.sum("words").over(before), F.lit(0)))
    found = so_far.join(budgets, F.col("source").eqNullSafe(F.col("_s"))).withColumn("before", F.col("own") + F.col("base"))
    return found.where((F.col("before") < F.col("budget")) & (F.col("before") + F.col("words") >= F.col("budget"))).select("_s", F.col("at").alias("_at"), "before", "budget")


def plan_mix(rows: DataFrame, **shares) -> DataFrame:
    """rows: (doc_id, source, size, key). One row a source: source_size, target, epochs, and
    where the fractional draw ends: cut_key, cut_id, cut_part (words of that document)."""
    cell = F.floor(CELLS * (1 - F.exp(-F.col("key")))).cast("int")
    cells = stage(rows.withColumn("cell", cell).groupBy("source", "cell").agg(F.sum("size").alias("words")), "cells")
    plan = targets(cells.groupBy("source").agg(F.sum("words").alias("source_size")), **shares)
    plan = plan.withColumn("epochs", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long"))
    plan = stage(plan.withColumn("budget", F.floor(F.col("target")).cast("long") - F.col("epochs") * F.col("source_size")), "targets")
    budgets = plan.select(F.col("source").alias("_s"), "budget").withColumn("base", F.lit(0).cast("long"))
    blocks = cells.groupBy("source", F.floor(F.col("cell") / BLOCK).alias("at")).agg(F.sum("words").alias("words"))
    block = _where_it_ends(blocks, budgets).withColumnRenamed("_at", "_block")
    inside = cells.withColumnRenamed("cell", "at").join(block.select(F.col("_s").alias("_z"), "_block"), F.col("source").eqNullSafe(F.col("_z")) & (F.floor(F.col("at") / BLOCK) == F.col("_block"))).select("source", "at", "words")
    ends = _where_it_ends(inside, block.select("_s", "budget", F.col("before").alias("base"))).withColumnRenamed("_at", "_c")
    there = rows.withColumn("cell", cell).join(F.broadcast(ends) if _few(plan) else ends, F.col("source").eqNullSafe(F.col("_s")) & (F.col("cell") == F.col("_c")))
    order = Window.partitionBy("source").orderBy("key", "doc_id")
    so_far = F.col("before") + F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, 0))
    there = there.withColumn("so_far", so_far).where((F.col("so_far") >= F.col("budget")) & (F.col("so_far") - F.col("size") < F.col("budget")))
    cut = there.groupBy("source").agg(F.min(F.struct("key", "doc_id", (F.col("budget") - F.col("so_far") + F.col("size")).alias("part"))).alias("cut")).select(F.col("source").alias("_s"), "cut")
    return stage(plan.join(cut, F.col("source").eqNullSafe(F.col("_s")), "left").select("source", "source_size", "weight", "target", "epochs", F.col("cut.key").alias("cut_key"), F.col("cut.doc_id").alias("cut_id"), F.col("cut.part").alias("cut_part")), "mixplan")


def _few(plan: DataFrame) -> bool:
    return plan.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES


def _with_plan(rows: DataFrame, plan: DataFrame, source: str) -> DataFrame:
    plan = plan.withColumnRenamed("source", "_source")
    return rows.join(F.broadcast(plan) if _few(plan) else plan, F.col(source).eqNullSafe(F.col("_source")), "left").drop("_source")


def _fraction(key: Column, doc_id: Column, size: Column) -> Column:
    """Words that the fractional draw takes of a document."""
    same = (key == F.col("cut_key")) & doc_id.eqNullSafe(F.col("cut_id"))
    first = (key < F.col("cut_key")) | ((key == F.col("cut_key")) & (doc_id < F.col("cut_id")))
    return F.when(same, F.least(F.col("cut_part"), size)).when(first, size).otherwise(0)


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: int = 17, **shares) -> DataFrame:
    """One row per input row: doc_id, source, size, source_size, target, taken (words)."""
    rows = stage(_measured(docs, id_col, text_col, source_col, seed), "sizes")
    joined = _with_plan(rows, plan_mix(rows, **shares), "source")
    taken = F.col("epochs") * F.col("size") + _fraction(F.col("key"), F.col("doc_id"), F.col("size"))
    return joined.select("doc_id", "source", "size", "source_size", "target", taken.cast("long").alias("taken"))


def mixed_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: int = 17, **shares) -> DataFrame:
    """The mix as rows of docs: a document appears once per epoch, and the one at which the
    budget ends is there whole if at least half of it was asked for. Texts aren't shuffled."""
    rows = stage(_measured(docs, id_col, text_col, source_col, seed), "sizes")
    plan_name, key_name, size_name, source_name, copy_name = (fresh(docs, x) for x in ("plan", "key", "size", "source", "copy"))
    plan = plan_mix(rows, **shares).select(F.col("source").alias(source_name), F.struct("epochs", "cut_key", "cut_id", "cut_part").alias(plan_name))
    key, size, end = F.col(key_name), F.col(size_name), lambda x: F.col(plan_name)[x]
    same = (key == end("cut_key")) & F.col(id_col).eqNullSafe(end("cut_id"))
    first = (key < end("cut_key")) | ((key == end("cut_key")) & (F.col(id_col) < end("cut_id")))
    extra = F.when(same & (2 * end("cut_part") >= size), 1).when(same, 0).when(first, 1).otherwise(0)
    joined = docs.join(F.broadcast(plan) if _few(plan) else plan, docs[source_col].eqNullSafe(F.col(source_name)), "left")
    joined = joined.withColumns({key_name: -F.log(draw(F.col(id_col), seed)) / quality_weight(F.col(text_col)), size_name: word_count(F.col(text_col))})
    copies = F.when(size > 0, end("epochs") + extra).otherwise(0)
    return joined.withColumn(copy_name, F.explode(F.array_repeat(F.lit(1), copies.cast("int")))).select(*docs.columns)
