"""Mixing sources to target weights by a low-discrepancy schedule (native Spark).

1. Per source: its size in words, its weight, and its target by water filling: targets
   share all words by weight, none goes above ``max_epochs`` times its source's size,
   the excess is shared again by weight among the others.
2. Golden-ratio points ``frac(i * phi)`` are mapped through the cumulative targets to
   sources; the slots of a source are ranked. A source with a target in which no point
   falls gets one slot after the others.
3. Each source's documents are shuffled by the md5 of the id and laid end to end (again
   and again, up to ``max_epochs`` times), up to the target. That stream is cut into as
   many blocks of equal numbers of words (but for rounding) as the source has slots, and
   block r is drawn by the slot of rank r. What is taken of a document is what the slots
   draw of it; the targets are met exactly, whatever the number of slots.

There are ``n_slots`` slots, or one a word where there are fewer words.

Running totals are taken within buckets of the md5 prefix, then offsets of buckets within
coarser buckets, then offsets of those, so a source that holds a third of all rows is
spread over many tasks. What is ordered in one task is bounded: one row per source,
``n_slots`` slots, and about the square root of the number of buckets.

Edge cases: null text = 0 words, never taken; null source is a source of its own and
sorts last; an empty table or one without words gives targets 0 and takes nothing; rows
tied on doc_id are ordered by size, then by a hash of the text (rows equal in all are
interchangeable); repeated rows are documents of their own; extra columns, whatever their
names, are ignored by ``mix`` and kept by ``repeated_documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from projclust.llm.store import free_name
from projclust.session import written

WEIGHTS = (5, 2, 1)
WORD = r"[^\x20\x09-\x0D]+"
PHI = 0.6180339887498949
N_SLOTS = 1 << 16


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, max_epochs: int = 3) -> DataFrame:
    """``source, source_no, source_size, target, cum_lo`` from ``source, size``: one row a source."""
    per = sizes.groupBy("source").agg(F.coalesce(F.sum("size"), F.lit(0)).cast("bigint").alias("source_size"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(w) for w in weights]), ((F.col("source_no") % len(weights)) + 1).cast("int"))
    per = per.withColumn("source_no", F.row_number().over(by_name) - 1).withColumn("w", weight.cast("bigint"))
    cap = F.col("source_size") * max_epochs
    whole = Window.partitionBy()
    asc = Window.orderBy(cap / F.col("w"), "source_no")
    per = per.withColumns({"total": F.sum("source_size").over(whole), "w_all": F.sum("w").over(whole)})
    per = per.withColumns({
        "caps_before": F.coalesce(F.sum(cap).over(asc.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)),
        "w_before": F.coalesce(F.sum("w").over(asc.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)),
    })
    over = cap.cast("double") * (F.col("w_all") - F.col("w_before")) < F.col("w").cast("double") * (F.col("total") - F.col("caps_before"))
    per = per.withColumn("capped", over)
    per = per.withColumns({
        "cap_sum": F.coalesce(F.sum(F.when(F.col("capped"), cap)).over(whole), F.lit(0)),
        "w_open": F.coalesce(F.sum(F.when(~F.col("capped"), F.col("w"))).over(whole), F.lit(1)),
    })
    share = (F.col("w") * (F.col("total") - F.col("cap_sum"))).cast("double") / F.col("w_open")
    per = per.withColumn("target", F.when(F.col("capped"), cap.cast("double")).otherwise(share))
    upto = Window.orderBy("source_no").rowsBetween(Window.unboundedPreceding, -1)
    return per.select("source", "source_no", "source_size", "target", "total", F.coalesce(F.sum("target").over(upto), F.lit(0.0)).alias("cum_lo"), F.floor(F.col("target") + 0.5).cast("bigint").alias("take"))


def slots(targets: DataFrame, n_slots: int = N_SLOTS) -> DataFrame:
    """``slot, source_no, block, blocks``: the schedule, a golden-ratio point per slot; of
    each slot the source, its rank there, and how many slots the source has."""
    spark = targets.sparkSession
    high = F.col("id") - F.col("id") % 1048576
    point = F.expr(f"(id % 1048576) * {PHI!r}D") + (high / 1048576) * ((1048576 * PHI) % 1.0)
    marks = targets.where("take > 0").select((F.col("cum_lo") / F.col("total")).alias("u"), F.lit(0).alias("kind"), F.lit(None).cast("bigint").alias("slot"), "source_no")
    points = spark.range(n_slots).select((point - F.floor(point)).alias("u"), F.lit(1).alias("kind"), F.col("id").alias("slot"), F.lit(None).cast("int").alias("source_no"))
    line = Window.orderBy("u", "kind", "source_no").rowsBetween(Window.unboundedPreceding, 0)
    hit = marks.unionByName(points).withColumn("source_no", F.last("source_no", ignorenulls=True).over(line)).where("kind = 1 and source_no is not null").select("slot", "source_no")
    missed = targets.where("take > 0").select("source_no").join(hit, "source_no", "left_anti")
    late = missed.select((F.row_number().over(Window.orderBy("source_no")) - 1 + n_slots).cast("bigint").alias("slot"), "source_no")
    own = Window.partitionBy("source_no")
    return hit.unionByName(late).select("slot", "source_no", (F.row_number().over(own.orderBy("slot")) - 1).cast("bigint").alias("block"), F.count("*").over(own).alias("blocks"))


def laid_out(docs: DataFrame, digits: int) -> DataFrame:
    """Adds ``at``, the words of the same source before the row in shuffled order, and
    ``same``, the number of rows with its doc_id, source and text."""
    docs = docs.withColumn("shuffle_key", F.md5(F.concat(F.lit("mix:"), F.coalesce(F.col("doc_id").cast("string"), F.lit("null")))))
    docs = docs.withColumn("bucket", F.substring("shuffle_key", 1, digits))
    before = Window.unboundedPreceding, -1
    total = lambda of, over: F.coalesce(F.sum(of).over(over.rowsBetween(*before)), F.lit(0))
    sums = docs.groupBy("source_no", "bucket").agg(F.sum("size").alias("words")).withColumn("coarse", F.substring("bucket", 1, digits // 2))
    upper = sums.groupBy("source_no", "coarse").agg(F.sum("words").alias("words"))
    upper = upper.select("source_no", "coarse", total("words", Window.partitionBy("source_no").orderBy("coarse")).alias("far"))
    fine = sums.select("source_no", "coarse", "bucket", total("words", Window.partitionBy("source_no", "coarse").orderBy("bucket")).alias("near"))
    offsets = fine.join(upper, ["source_no", "coarse"]).select("source_no", "bucket", (F.col("far") + F.col("near")).alias("offset"))
    inner = Window.partitionBy("source_no", "bucket").orderBy("shuffle_key", "size", "raw")
    tied = Window.partitionBy("source_no", "bucket", "shuffle_key", "size", "raw")
    local = docs.withColumns({"inner_at": total("size", inner), "same": F.count("*").over(tied)})
    return local.join(offsets, ["source_no", "bucket"]).withColumn("at", F.col("inner_at") + F.col("offset")).drop("inner_at", "offset", "bucket", "shuffle_key")


def mix(documents: DataFrame, weights: tuple[int, ...] = WEIGHTS, max_epochs: int = 3, n_slots: int = N_SLOTS, bucket_rows: int = 512, schedule=slots) -> tuple[DataFrame, DataFrame]:
    """(documents with what is taken of them, schedule pieces).

    Documents: ``doc_id, source, raw, source_no, size, source_size, target, at, same,
    take`` (``raw`` a hash of the text). Pieces, one row per part of a document in a block:
    ``slot, source_no, block, doc_id, source, raw, same, size, at, epoch, from_word, words``; reading the pieces by slot gives the
    mixed stream. Only blocks that ``schedule`` gives a slot are drawn.
    """
    base = documents.select("doc_id", "source", F.xxhash64("text").alias("raw"), F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("bigint").alias("size"))
    base = written(base, "mix-sizes")  # words are counted once
    n_rows, words = base.agg(F.count("*"), F.sum("size")).first()
    targets = written(source_targets(base, weights, max_epochs), "mix-targets")
    digits = 1
    while n_rows / 16**digits > bucket_rows:
        digits += 1
    known = targets.select(F.col("source").alias("of"), "source_no", "source_size", "target", "take")
    docs = written(laid_out(base.join(known, F.col("source").eqNullSafe(F.col("of"))).drop("of"), digits), "mix-order")
    drawn = written(schedule(targets, max(1, min(n_slots, words or 0))), "mix-slots")
    blocks = drawn.groupBy("source_no").agg(F.max("blocks").alias("blocks"))
    parts = docs.where("size > 0").join(F.broadcast(blocks), "source_no")
    parts = parts.withColumn("epoch", F.explode(F.sequence(F.lit(0), F.lit(max_epochs - 1))))
    start = F.col("epoch") * F.col("source_size") + F.col("at")
    parts = parts.withColumns({"start": start, "stop": F.least(start + F.col("size"), F.col("take"))}).where("start < stop")
    # block r has the words from r * take div blocks on
    parts = parts.withColumn("block", F.explode(F.expr("sequence(((start + 1) * blocks - 1) div take, (stop * blocks - 1) div take)")))
    lo, hi = F.greatest("start", F.expr("block * take div blocks")), F.least("stop", F.expr("(block + 1) * take div blocks"))
    parts = parts.select("source_no", "doc_id", "source", "raw", "same", "size", "at", "epoch", "block", (lo - F.col("start")).alias("from_word"), (hi - lo).alias("words")).where("words > 0")
    return docs, parts.join(drawn.select("source_no", "block", "slot"), ["source_no", "block"])


def mixed_documents(documents: DataFrame, **how) -> DataFrame:
    """Per document: ``doc_id, size, source_size, target, taken, first_slot, n_pieces``:
    words taken, the first slot that draws any (-1 if none) and the number of parts."""
    docs, pieces = mix(documents, **how)
    taken = pieces.groupBy("source_no", "at").agg(F.sum("words").alias("taken"), F.min("slot").alias("first_slot"), F.count("*").alias("n_pieces"))
    some = docs.where("size > 0").join(taken, ["source_no", "at"], "left")
    none = docs.where("size = 0").withColumns({"taken": F.lit(0), "first_slot": F.lit(-1), "n_pieces": F.lit(0)})
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("bigint").alias(c)
    columns = ["doc_id", "size", "source_size", "target", zero("taken"), F.coalesce("first_slot", F.lit(-1)).cast("bigint").alias("first_slot"), zero("n_pieces")]
    return some.select(*columns).unionByName(none.select(*columns))


def repeated_documents(documents: DataFrame, **how) -> DataFrame:
    """The documents as the mix repeats them, in the order of the slots: a whole document
    stands for each epoch in which at least half of its words are taken, at the first slot
    that draws some of them there. Documents without words stay once, at the end; rows that
    share doc_id, source and text share their copies evenly (rounded up)."""
    names = documents.columns
    _, pieces = mix(documents, **how)
    per_epoch = pieces.groupBy("source_no", "at", "epoch", "doc_id", "source", "raw", "same", "size").agg(F.sum("words").alias("words"), F.min("slot").alias("slot"))
    copies = per_epoch.where("2 * words >= size").groupBy("doc_id", "source", "raw").agg(F.sort_array(F.collect_list("slot")).alias("slots"), F.max("same").alias("rows"))
    key = [free_name(names, f"mix_{c}") for c in ("doc_id", "source", "raw", "slots", "slot")]
    share = F.slice("slots", F.lit(1), F.ceil(F.size("slots") / F.col("rows")).cast("int"))
    copies = copies.select(*[F.col(c).alias(k) for c, k in zip(("doc_id", "source", "raw"), key, strict=False)], share.alias(key[3]))
    same = documents["doc_id"].eqNullSafe(F.col(key[0])) & documents["source"].eqNullSafe(F.col(key[1])) & (F.xxhash64(documents["text"]) == F.col(key[2]))
    some = F.coalesce(documents["text"].rlike(WORD), F.lit(False))
    last = documents.where(~some).withColumn(key[4], F.lit(1 << 62))
    repeated = documents.where(some).join(copies, same).withColumn(key[4], F.explode(key[3])).select(*names, key[4])
    return repeated.unionByName(last).sortWithinPartitions(key[4]).select(*names)
