"""Mixing sources to target weights by weighted fair queueing.

Each source is a queue of its documents in a shuffled order, followed by the
same queue again for further copies. A document enters as packets of at most
`PACKET` words. A packet's virtual finish time is the words of its queue up to
and including it, divided by its source's target: sources thus advance at
rates in proportion to their targets. All packets are sorted by that time, and
the mix is cut where its words reach the total budget; the packet that crosses
the cut gives its words before it. A source ends within a packet of its target.

Nothing puts a source or the whole mix into one task. Words of a queue before a
document are sums in two levels: documents fall into buckets of their shuffle
hash, bucket totals (at most 4096 per source) get running sums first, and exact
sums run inside a (source, bucket). The sort is by ranges of virtual time:
since all sources advance evenly in it, slots of equal length hold about equally
many words and are good splitters; slot totals (at most 2 * SLOTS) get running
sums, and exact ones run inside a slot.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from leanarchive.llm.tables import n_words, written

PACKET = 256
#: Words of a slot at least, and slots of the time in which each queue passes once at most.
SLOT_WORDS, SLOTS = 1 << 20, 1 << 16


def source_targets(sized: DataFrame, weights: Sequence[float] = (5, 2, 1), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(src, source_no, source_size, weight, target, budget) of each source; at most one row a source.

    Sources in code point order, null last, take the weights in turn. Targets
    are in proportion to the weights and sum to share * all words, none above
    cap * its source's words; what a capped source leaves is shared again by
    weight. In closed form: with sources ordered by size / weight, the first j
    are capped, j being the fewest for which the next one fits. budget is what
    targets sum to, in whole words; source_no counts from 1 in code point order.
    """
    per = sized.groupBy("src").agg(F.sum("size").cast("long").alias("source_size"))
    cycle = F.array(*[F.lit(float(w)) for w in weights])
    order = W.orderBy(F.col("src").cast("binary").asc_nulls_last())
    by_room = W.orderBy(F.col("source_size") / F.col("weight"), F.col("src").cast("binary").asc_nulls_last())
    earlier, later, everyone = by_room.rowsBetween(W.unboundedPreceding, -1), by_room.rowsBetween(0, W.unboundedFollowing), W.partitionBy()
    level = (F.lit(share) * F.sum("source_size").over(everyone) - F.lit(cap) * F.coalesce(F.sum("source_size").over(earlier), F.lit(0))) / F.sum("weight").over(later)
    ranked = per.withColumn("source_no", F.row_number().over(order)).withColumn("weight", F.element_at(cycle, ((F.col("source_no") - 1) % len(weights) + 1).cast("int"))).withColumn("level", level).withColumn("nth", F.row_number().over(by_room))
    fits = F.col("level") * F.col("weight") <= F.lit(cap) * F.col("source_size")
    common = ranked.withColumn("common", F.min(F.when(fits, F.struct("nth", "level"))).over(everyone)["level"])
    target = F.least(F.lit(cap) * F.col("source_size"), F.coalesce(F.col("common") * F.col("weight"), F.lit(cap) * F.col("source_size")))
    budget = F.floor(F.lit(min(share, cap)) * F.sum("source_size").over(everyone)).cast("long")
    return common.select("src", "source_no", "source_size", "weight", target.cast("double").alias("target"), budget.alias("budget"))


def sized(docs: DataFrame, seed: int = 42, *other: Column) -> DataFrame:
    """(doc_id, src, size, h, and others) of every row; h is its place in the shuffle, from identifier and text."""
    h = F.md5(F.concat_ws(":", F.lit(str(seed)), docs["doc_id"].cast("string"), docs["text"]).cast("binary"))
    return docs.select(docs["doc_id"], docs["source"].alias("src"), n_words(docs["text"]).alias("size"), h.alias("h"), *other)


def queued(rows: DataFrame, weights: Sequence[float], share: float, copies: int, narrow: DataFrame | None = None) -> DataFrame:
    """rows (doc_id, src, size, h, and others) with words, in their source's queue: source_no, source_size, target, budget, start.

    narrow: the same rows without others, from which totals come; rows itself if None.
    Rows equal in identifier and text stand in any order: they have equal sizes.
    """
    narrow = rows if narrow is None else narrow
    targets = source_targets(narrow, weights, share, float(copies))
    bucket = F.substring("h", 1, 3)
    totals = narrow.where("size > 0").groupBy("src", bucket.alias("bucket")).agg(F.sum("size").alias("words"))
    before = F.coalesce(F.sum("words").over(W.partitionBy("src").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    offsets = totals.select("src", "bucket", before.alias("before"))
    plan = offsets.join(targets, offsets.src.eqNullSafe(targets.src)).select(offsets.src.alias("o_src"), offsets.bucket.alias("o_bucket"), "before", "source_no", "source_size", "target", "budget")
    with_words = rows.where("size > 0").withColumn("bucket", bucket)
    inside = W.partitionBy("src", "bucket").orderBy("h", "doc_id", "size").rowsBetween(W.unboundedPreceding, 0)
    placed = with_words.withColumn("inside", F.sum("size").over(inside)).join(plan, F.col("src").eqNullSafe(F.col("o_src")) & (F.col("bucket") == F.col("o_bucket")))
    return placed.withColumn("start", F.col("before") + F.col("inside") - F.col("size")).drop("h", "bucket", "inside", "before", "o_src", "o_bucket")


def packets(queue: DataFrame, copies: int, packet: int) -> DataFrame:
    """queue with a row per packet of each copy: copy and part (from 0), words, virtual_finish."""
    each = queue.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(copies - 1)))).withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.expr(f"(size - 1) div {packet}"))))
    words = F.least(F.lit(packet).cast("long"), F.col("size") - F.col("part") * packet)
    upto = F.col("start") + F.col("copy") * F.col("source_size") + F.col("part") * packet + F.col("words")
    return each.withColumn("words", words).withColumn("virtual_finish", upto / F.col("target"))


#: The order of the mix; a total one, as a place in a queue belongs to one document.
ORDER = ("virtual_finish", "source_no", "start", "copy", "part")


def cut(parts: DataFrame) -> DataFrame:
    """parts sorted by ranges of virtual time, with given: the words of each before the mix reaches the budget."""
    slots = F.least(F.lit(SLOTS).cast("long"), F.ceil(F.col("budget") / F.lit(SLOT_WORDS)))
    parts = parts.withColumn("slot", F.least(F.floor(F.col("virtual_finish") * slots), 2 * slots).cast("long"))
    totals = parts.groupBy("slot").agg(F.sum("words").alias("words"))
    offsets = totals.select(F.col("slot").alias("o_slot"), F.coalesce(F.sum("words").over(W.orderBy("slot").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("slot_before"))
    inside = W.partitionBy("slot").orderBy(*ORDER).rowsBetween(W.unboundedPreceding, 0)
    ordered = parts.repartitionByRange("slot").withColumn("inside", F.sum("words").over(inside))
    # at most 2 * SLOTS + 1 rows
    placed = ordered.join(F.broadcast(offsets), F.col("slot") == F.col("o_slot"))
    room = F.col("budget") - F.col("slot_before") - (F.col("inside") - F.col("words"))
    return placed.withColumn("given", F.greatest(F.lit(0).cast("long"), F.least("words", room))).drop("slot", "o_slot", "inside", "slot_before")


def mix(docs: DataFrame, weights: Sequence[float] = (5, 2, 1), share: float = 1.5, copies: int = 2, packet: int = PACKET, seed: int = 42) -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, start (words of its source before it in the queue), taken.

    taken is what the document's packets give before the cut, over all copies.
    Documents without words (null, empty or blank texts) stand in no queue:
    start null, taken 0; a source without words has target 0. Rows that repeat
    an identifier, and rows without one, are separate documents. The order
    depends on identifiers and texts alone, so reruns agree. Other columns of
    docs are not read. An empty table gives an empty result.
    """
    narrow = written(sized(docs, seed), "sized")
    parts = cut(packets(queued(narrow, weights, share, copies), copies, packet))
    keys = ["doc_id", "src", "size", "source_size", "target", "start"]
    taken = parts.groupBy("source_no", *keys).agg(F.sum("given").alias("taken")).select(*keys, "taken")
    targets = source_targets(narrow, weights, share, float(copies))
    none = narrow.where("size = 0")
    idle = none.join(targets, none.src.eqNullSafe(targets.src)).select("doc_id", none.src, "size", "source_size", "target", F.lit(None).cast("long").alias("start"), F.lit(0).cast("long").alias("taken"))
    return taken.unionByName(idle).withColumnRenamed("src", "source")


def mixed_order(docs: DataFrame, weights: Sequence[float] = (5, 2, 1), share: float = 1.5, copies: int = 2, packet: int = PACKET, seed: int = 42) -> DataFrame:
    """The mix itself: (doc_id, source, copy, part, first_word, words, virtual_finish) of each packet, in its order, cut at the budget."""
    narrow = written(sized(docs, seed), "sized")
    parts = cut(packets(queued(narrow, weights, share, copies), copies, packet)).where("given > 0").orderBy(*ORDER)
    return parts.select("doc_id", F.col("src").alias("source"), "copy", "part", (F.col("part") * packet).alias("first_word"), F.col("given").alias("words"), "virtual_finish")


def mixed_documents(docs: DataFrame, weights: Sequence[float] = (5, 2, 1), share: float = 1.5, copies: int = 2, packet: int = PACKET, seed: int = 42) -> DataFrame:
    """Rows of docs in the mix, whole, once for each copy of which a packet stands before the cut; their columns are those of docs.

    Documents without words are not in a mix. Rows without an identifier and
    rows that repeat one get the copies of their own places in the queue. The
    sorted mix of the narrow rows gives the last packet before the cut; each
    whole row compares its copies' first packets with it, so texts move once,
    into their queues. Clashing column names don't matter: rows travel as one
    value. An empty table gives an empty result.
    """
    narrow = written(sized(docs, seed), "sized")
    # of each packet's order alone, so that the greatest of those before the cut is the last
    last = cut(packets(queued(narrow, weights, share, copies), copies, packet)).where("given > 0").agg(F.max(F.struct(*ORDER)).alias("last")).first()["last"]
    if last is None:
        return docs.limit(0)
    end = F.struct(*[F.lit(last[c]).alias(c) for c in ORDER])
    queue = queued(sized(docs, seed, F.struct(*[docs[c] for c in docs.columns]).alias("row")), weights, share, copies, narrow)
    first = F.least(F.lit(packet).cast("long"), F.col("size"))
    begins = [F.struct(((F.col("start") + c * F.col("source_size") + first) / F.col("target")).alias("virtual_finish"), "source_no", "start", F.lit(c).alias("copy"), F.lit(0).cast("long").alias("part")) for c in range(copies)]
    times = queue.withColumn("times", sum((F.when(b <= end, 1).otherwise(0) for b in begins), F.lit(0)))
    return times.where("times > 0").select("row", F.explode(F.sequence(F.lit(1), F.col("times")))).select("row.*")
