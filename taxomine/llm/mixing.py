"""Mixing sources to target weights by Sainte-Laguë apportionment, in DataFrame functions only.

Edge cases: null text counts no words; a null source is a source of its own, ordered last; a null doc_id
is a document like others; repeated rows are documents of their own; sources without words get target 0
and nothing is taken; a very long text is one document of many words, of which a part may be taken; ties between quotients go to
the lower source or shard, nulls last; an empty table gives an empty result. Extra columns, whatever their names, are ignored
or passed through.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from taxomine.llm.names import unused
from taxomine.session import cut

WORD = r"[^\x20\x09-\x0D]+"
CYCLE = (5, 2, 1)


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = CYCLE, most: int = 3) -> DataFrame:
    """source, source_size, n_docs, target: shares by weight, capped at ``most`` times the source's size.

    One row per source goes through one window: capped sources come first when ordered by cap per weight,
    so one running sum finds the level at which no source is above its cap any more.
    """
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n_docs"))
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    cycle = F.array(*[F.lit(w) for w in weights])
    per = per.withColumn("_w", F.element_at(cycle, (F.pmod(rank - 1, F.lit(len(weights))) + 1).cast("int")).cast("long"))
    per = per.withColumn("_cap", F.col("source_size") * most)
    order = Window.orderBy((F.col("_cap") / F.col("_w")).asc(), F.col("source").asc_nulls_last())
    everything = Window.partitionBy()
    big = lambda c: c.cast("decimal(19,0)")
    per = (
        per.withColumn("_total", F.sum("source_size").over(everything))
        .withColumn("_before", F.coalesce(F.sum("_cap").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
        .withColumn("_open", F.sum("_w").over(order.rowsBetween(Window.currentRow, Window.unboundedFollowing)))
        .withColumn("_full", big(F.col("_cap")) * big(F.col("_open")) <= big(F.col("_w")) * big(F.col("_total") - F.col("_before")))
        .withColumn("_rest", F.col("_total") - F.sum(F.when(F.col("_full"), F.col("_cap")).otherwise(0)).over(everything))
        .withColumn("_share", F.sum(F.when(F.col("_full"), 0).otherwise(F.col("_w"))).over(everything))
    )
    target = F.when(F.col("_full"), F.col("_cap").cast("double")).otherwise((F.col("_w") * F.col("_rest")).cast("double") / F.col("_share"))
    return per.select("source", "source_size", "n_docs", target.alias("target"))


def apportion(rows: DataFrame, group: list[str], key: list[str], weight: str, seats: str, quota: str = "quota") -> DataFrame:
    """Sainte-Laguë within each group: rows plus an integer ``quota`` that adds up to the group's seats.

    Highest quotients weight / (2j - 1) win. Two divisors bracket the answer, so only about three
    quotients per row are ranked, however many seats there are. Ties go to the lower key.
    """
    whole = Window.partitionBy(*[F.col(g) for g in group]) if group else Window.partitionBy()
    w, n = F.col(weight).cast("double"), F.col(seats).cast("double")
    m, total = F.count(F.lit(1)).over(whole), F.sum(weight).over(whole)
    share = F.when(total > 0, w / total).otherwise(0.0)
    rows = rows.withColumn("_lo", F.greatest(F.lit(0), F.floor(share * (n - m) + 0.5)).cast("long"))
    rows = rows.withColumn("_hi", F.when(share > 0, F.floor(share * (n + m) + 0.5).cast("long") + 1).otherwise(F.lit(0).cast("long")))
    rows = rows.withColumn("_left", F.col(seats) - F.sum("_lo").over(whole))
    tried = rows.where("_hi > _lo").select(*group, *key, weight, "_left", F.explode(F.sequence(F.col("_lo") + 1, F.col("_hi"))).alias("_j"))
    quotient = F.col(weight).cast("double") / (2 * F.col("_j") - 1)
    best = Window.partitionBy(*group).orderBy(quotient.desc(), *[F.col(k).asc_nulls_last() for k in key], F.col("_j"))
    won = tried.withColumn("_place", F.row_number().over(best)).where("_place <= _left")
    won = won.groupBy(*group, *key).agg(F.count(F.lit(1)).alias("_won"))
    both, same = rows.alias("r"), won.alias("x")
    on = [F.col(f"r.{c}").eqNullSafe(F.col(f"x.{c}")) for c in [*group, *key]]
    cols = [F.col(f"r.{c}") for c in rows.columns if not c.startswith("_")]
    return both.join(same, on, "left").select(*cols, (F.col("r._lo") + F.coalesce(F.col("x._won"), F.lit(0))).alias(quota))


def draw_key(doc_id: Column, text: Column, seed: int) -> Column:
    """Rows without doc_id are drawn by their text, so they do not all meet in one shard."""
    return F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.concat(F.lit("null:"), F.coalesce(text, F.lit(""))))))


def mix(docs: DataFrame, weights: tuple[int, ...] = CYCLE, most: int = 3, block: int = 16, seed: int = 17, shard_docs: int = 2_000, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, source, size, source_size, target, shard, quota, taken for every document.

    Blocks of ``block`` words are apportioned to sources by target, then to each source's shards by
    size. A shard's documents stand in seeded order; whole rounds come first, then blocks from the start
    of that order, so no document is taken more than ``most`` times. Shards hold about ``shard_docs``
    documents, so a hot source is many windows. carry: further columns of docs to return.
    """
    sizes = cut(docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), draw_key(F.col("doc_id"), F.col("text"), seed).alias("draw"), *carry), "mix-sizes")
    targets = source_targets(sizes, weights, most)
    total = F.sum("source_size").over(Window.partitionBy())
    targets = targets.withColumn("seats", F.floor(total / block + 0.5).cast("long"))
    targets = apportion(targets, [], ["source"], "target", "seats", "blocks").drop("seats")
    t, s = cut(targets, "mix-targets").alias("t"), sizes.alias("s")
    n_shards = F.ceil(F.col("t.n_docs") / shard_docs)
    slot = F.conv(F.substring("s.draw", 1, 8), 16, 10).cast("long")
    dealt = s.join(t, F.col("s.source").eqNullSafe(F.col("t.source"))).select(
        "s.doc_id", "s.source", "s.size", "s.draw", "t.source_size", "t.target", "t.blocks", F.pmod(slot, n_shards).alias("shard"), *[f"s.{c}" for c in carry])
    shards = dealt.groupBy("source", "shard").agg(F.sum("size").alias("shard_size"), F.first("blocks").alias("blocks"))
    shards = apportion(shards, ["source"], ["shard"], "shard_size", "blocks")
    d, q = dealt.alias("d"), shards.alias("q")
    on = F.col("d.source").eqNullSafe(F.col("q.source")) & (F.col("d.shard") == F.col("q.shard"))
    rows = d.join(q, on).select("d.doc_id", "d.source", "d.size", "d.source_size", "d.target", "d.shard", "d.draw", "q.shard_size", "q.quota", *[f"d.{c}" for c in carry])
    order = Window.partitionBy("source", "shard").orderBy("draw", F.col("doc_id"), "size").rowsBetween(Window.unboundedPreceding, -1)
    words = F.least(F.col("quota") * block, F.col("shard_size") * most)
    rounds = F.when(F.col("shard_size") > 0, F.floor(words / F.col("shard_size"))).otherwise(0).cast("long")
    rows = rows.withColumn("_before", F.coalesce(F.sum("size").over(order), F.lit(0))).withColumn("_rounds", rounds)
    more = words - F.col("_rounds") * F.col("shard_size") - F.col("_before")
    taken = F.col("_rounds") * F.col("size") + F.greatest(F.lit(0), F.least(F.col("size"), more))
    return rows.select("doc_id", "source", "size", "source_size", "target", "shard", "quota", taken.cast("long").alias("taken"), *carry)


NO_ID = -(1 << 63)


def mixed_rows(docs: DataFrame, weights: tuple[int, ...] = CYCLE, most: int = 3, seed: int = 17) -> DataFrame:
    """docs with every document as often as the mix takes it, all columns.

    Documents stay whole here: the words taken are rounded to a number of copies from 0 to ``most``.
    docs must hold a (doc_id, text) once.
    """
    d, th, n, copy = unused(docs, "_d", "_th", "_copies", "_copy")
    key = F.coalesce(F.col("doc_id").cast("bigint"), F.lit(NO_ID))
    keyed = docs.withColumn(d, key).withColumn(th, F.xxhash64("text"))
    plan = mix(keyed.select("doc_id", "source", "text", d, th), weights, most, seed=seed, carry=(d, th))
    copies = F.when(F.col("size") > 0, F.floor(F.col("taken") / F.col("size") + 0.5)).otherwise(0).cast("int")
    plan = plan.select(d, th, copies.alias(n)).where(F.col(n) > 0)
    rows = keyed.join(plan, [d, th])
    return rows.withColumn(copy, F.explode(F.sequence(F.lit(1), F.col(n)))).drop(d, th, n, copy)
