"""Mixing sources to target weights by a low-discrepancy schedule, in DataFrame functions only.

1. Targets: sources in code-point order (null last) weigh 5, 2, 1, repeating, and share 150 % of all
   words; a target stops at twice its source's size and the excess goes to the others by weight. The
   fixed point is a water level: target = min(weight * level, 2 * size).
2. Blocks: each source's documents, in the order of a hash, form one line of words, cut into blocks of
   `block_words` words; the last block may be short.
3. Schedule: slot i holds the i-th point of the golden-ratio sequence, (i * 1327217885 mod 2**31) / 2**31.
   The point falls into one source's stretch of the cumulated weights, so every stretch of slots has
   each source in proportion, up to a logarithmic discrepancy.
4. Slots are ranked within their source, and rank r takes the source's block r mod (number of blocks).
   A source gets at most two rounds of its blocks, so no document is taken more than twice.

A hot source is no hot key: lines are summed in hash buckets (counts per bucket first, then running
sums within a bucket), slots are ranked in chunks (counts per span of chunks, then per chunk, then slots), so that
no task orders a source's chunks: 10**13 words of one source are 37,000 spans. Blocks join by (source, block).

Defined results: a null or blank text has size 0 and takes 0; a null source is a source of its own; equal
rows of one document (same id and text) share the order among them by a row number, and each is taken as
its own place on the line says; a table without words takes nothing; a null doc_id is hashed as the empty text;
a very long text is many blocks; other columns are ignored by `mixed` and kept by `materialised`; an empty table
gives an empty result. The schedule's points repeat after PERIOD slots, whole periods, so proportions hold.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import corpus

WEIGHTS = (5, 2, 1)
SHARE = 1.5
CAP = 2
#: Words of a block: what a slot takes.
BLOCK_WORDS = 16
#: Slots ranked together, hash buckets of a source's line, and cells of the unit interval for the lookup of a point.
CHUNK_SLOTS = 1 << 12
#: Chunks whose counts are summed together.
SPAN_CHUNKS = 1 << 12
LINE_BUCKETS = 1 << 12
CELLS = 1 << 10
GOLDEN = 1327217885
PERIOD = 1 << 31


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def sized(docs: DataFrame) -> DataFrame:
    """doc_id, source key (null-safe), size and place in the hash order."""
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.col("source").cast("string").alias("source"),
        word_count(F.col("text")).alias("size"),
    ).select(
        "doc_id",
        "size",
        F.when(F.col("source").isNull(), F.lit("1")).otherwise(F.concat(F.lit("0"), "source")).alias("sk"),
        F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")).alias("place"),
    ).withColumn("bucket", F.conv(F.substring("place", 1, 3), 16, 10).cast("int"))


def targets(sizes: DataFrame) -> DataFrame:
    """sk, source_size, weight, target, and the stretch [low, high) of the unit interval. One row a source."""
    per = sizes.groupBy("sk").agg(F.sum("size").cast("long").alias("source_size"))
    by_name, all_rows = W.orderBy("sk"), W.partitionBy(F.lit(0))
    weight = F.element_at(F.array(*map(F.lit, WEIGHTS)), (F.row_number().over(by_name) - 1) % len(WEIGHTS) + 1)
    cap = (F.lit(float(CAP)) * F.col("source_size")).alias("cap")
    w = per.withColumn("weight", weight.cast("double")).withColumn("cap", cap).withColumn("ratio", F.col("cap") / F.col("weight"))
    before = W.orderBy("ratio", "sk").rowsBetween(W.unboundedPreceding, -1)
    level = (F.lit(SHARE) * F.sum("source_size").over(all_rows) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / (
        F.sum("weight").over(all_rows) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    )
    w = w.withColumn("level", level)
    # the first source, by ratio, whose level is below its ratio sets the water level of all behind it
    found = F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("ratio", "sk", "level"))).over(all_rows)
    w = w.withColumn("water", found["level"])
    w = w.withColumn("target", F.when(F.col("water").isNull(), F.col("cap")).otherwise(F.least("cap", F.col("weight") * F.col("water"))))
    total = F.sum("target").over(all_rows)
    upto = F.sum("target").over(by_name.rowsBetween(W.unboundedPreceding, 0))
    return w.select(
        "sk",
        "source_size",
        "target",
        total.alias("total"),
        F.when(total > 0, (upto - F.col("target")) / total).alias("low"),
        F.when(total > 0, upto / total).alias("high"),
    )


def line(sizes: DataFrame) -> DataFrame:
    """Documents with where each starts on its source's line of words."""
    by_bucket = sizes.groupBy("sk", "bucket").agg(F.sum("size").cast("long").alias("words"))
    ahead = W.partitionBy("sk").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)
    offsets = by_bucket.select("sk", "bucket", F.coalesce(F.sum("words").over(ahead), F.lit(0)).cast("long").alias("ahead"))
    within = W.partitionBy("sk", "bucket").orderBy("place", "doc_id", "size").rowsBetween(W.unboundedPreceding, -1)
    run = sizes.withColumn("inside", F.coalesce(F.sum("size").over(within), F.lit(0)))
    return run.join(offsets, ["sk", "bucket"]).select("doc_id", "sk", "size", (F.col("ahead") + F.col("inside")).cast("long").alias("start"))


def schedule(sources: DataFrame, n_slots: int, block_words: int) -> DataFrame:
    """slot, sk, rank in the source and block taken."""
    spark = sources.sparkSession
    cells = (
        sources.where("target > 0")
        .withColumn("cell", F.explode(F.sequence(F.floor(F.col("low") * CELLS), F.least(F.floor(F.col("high") * CELLS), F.lit(CELLS - 1).cast("long")))))
        .select("cell", "sk", "low", "high", F.ceil(F.col("source_size") / F.lit(block_words)).cast("long").alias("blocks"))
    )
    point = (F.col("id") % PERIOD) * F.lit(GOLDEN) % PERIOD / F.lit(float(PERIOD))
    slots = spark.range(n_slots).select(F.col("id").alias("slot"), point.alias("x")).withColumn("cell", F.floor(F.col("x") * CELLS))
    placed = slots.join(cells, "cell").where("x >= low and x < high")
    placed = placed.select("slot", "sk", "blocks", F.floor(F.col("slot") / CHUNK_SLOTS).alias("chunk"))
    counts = placed.groupBy("sk", "chunk").agg(F.count(F.lit(1)).alias("n")).withColumn("span", F.floor(F.col("chunk") / SPAN_CHUNKS))
    earlier = lambda *keys: W.partitionBy(*keys[:-1]).orderBy(keys[-1]).rowsBetween(W.unboundedPreceding, -1)
    spans = counts.groupBy("sk", "span").agg(F.sum("n").alias("n"))
    spans = spans.select("sk", "span", F.coalesce(F.sum("n").over(earlier("sk", "span")), F.lit(0)).alias("spans_ahead"))
    within = counts.select("sk", "span", "chunk", F.coalesce(F.sum("n").over(earlier("sk", "span", "chunk")), F.lit(0)).alias("chunks_ahead"))
    ahead = within.join(spans, ["sk", "span"]).select("sk", "chunk", (F.col("chunks_ahead") + F.col("spans_ahead")).alias("ahead"))
    inside = F.row_number().over(W.partitionBy("sk", "chunk").orderBy("slot")) - 1
    ranked = placed.withColumn("inside", inside).join(ahead, ["sk", "chunk"]).withColumn("rank", F.col("ahead") + F.col("inside"))
    return ranked.where(F.col("rank") < CAP * F.col("blocks")).select("slot", "sk", "rank", (F.col("rank") % F.col("blocks")).alias("block"))


def mixed(docs: DataFrame, block_words: int = BLOCK_WORDS) -> DataFrame:
    """doc_id, size, source_size, target and taken (words the mix takes of the document, repeats counted)."""
    spark = docs.sparkSession
    sizes = corpus.stored(sized(docs), "sizes")
    sources = corpus.stored(targets(sizes), "targets")
    total = sources.agg(F.max("total")).first()[0] or 0.0
    taken = schedule(sources, int(-(-total // block_words)), block_words).groupBy("sk", "block").agg(F.count(F.lit(1)).alias("times"))
    placed = line(sizes)
    last = F.floor((F.col("start") + F.col("size") - 1) / block_words)
    parts = placed.where("size > 0").withColumn("block", F.explode(F.sequence(F.floor(F.col("start") / block_words), last)))
    overlap = F.least(F.col("start") + F.col("size"), (F.col("block") + 1) * block_words) - F.greatest(F.col("start"), F.col("block") * block_words)
    words = parts.join(taken, ["sk", "block"]).groupBy("doc_id", "sk", "start", "size").agg(F.sum(overlap * F.col("times")).cast("long").alias("taken"))
    return (
        placed.join(words.select(F.col("doc_id").alias("_d"), F.col("sk").alias("_k"), F.col("start").alias("_s"), "taken"), F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("sk") == F.col("_k")) & (F.col("start") == F.col("_s")) & (F.col("size") > 0), "left")
        .join(sources.select("sk", "source_size", "target"), "sk")
        .select("doc_id", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"))
    )


def materialised(docs: DataFrame, block_words: int = BLOCK_WORDS) -> DataFrame:
    """The mix itself: documents with their columns, once for each round that takes them.

    The blocks that a partial round takes are the first on a source's line, so at most one document of a
    source is cut: its last copy has its first words only, joined by spaces.
    """
    columns = docs.columns
    own = "_mix"
    while any(c.startswith(own) for c in columns):
        own += "_"
    id_, size, whole, rest, n, copy = (f"{own}{c}" for c in ("id", "size", "whole", "rest", "n", "copy"))
    took = mixed(docs, block_words).withColumn(whole, F.when(F.col("size") > 0, F.floor(F.col("taken") / F.col("size"))).otherwise(1))
    took = took.withColumn(rest, F.when(F.col("size") > 0, F.col("taken") - F.col(whole) * F.col("size")).otherwise(0))
    by_id = W.partitionBy(id_, size)
    took = took.select(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).alias(id_), F.col("size").alias(size), whole, rest)
    took = took.withColumn(n, F.row_number().over(by_id.orderBy(whole, rest)))
    # rows of equal id and size are told apart by number; which of equal rows takes which share doesn't matter
    rows = docs.withColumn(id_, F.coalesce(F.col("doc_id").cast("string"), F.lit(""))).withColumn(size, word_count(F.col("text")))
    rows = rows.withColumn(n, F.row_number().over(by_id.orderBy("source")))
    joined = rows.join(took, [id_, size, n])
    words = F.regexp_extract_all("text", F.lit(r"([^\x20\x09-\x0D]+)"), F.lit(1))
    text = F.when(F.col(copy) <= F.col(whole), F.col("text")).otherwise(F.array_join(F.slice(words, F.lit(1), F.col(rest).cast("int")), " "))
    copies = (F.col(whole) + (F.col(rest) > 0).cast("int")).cast("int")
    out = joined.where(copies > 0).withColumn(copy, F.explode(F.sequence(F.lit(1), copies))).withColumn("text", text)
    if "n_chars" in columns:
        out = out.withColumn("n_chars", F.coalesce(F.length("text"), F.lit(0)).cast(docs.schema["n_chars"].dataType))
    return out.select(*columns)
