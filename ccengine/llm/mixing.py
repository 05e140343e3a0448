"""Mixing sources to target weights: fixed-length blocks of words, drawn into shards of fixed size by index.

Native. The words of each source form one stream that is cut into blocks. Each
source has a target, and as many slots as it takes to meet it to the word: the
last one may take a part of its block. All slots are put in a pseudorandom
order and cut into shards of equal size; so the sources' counts in a shard are
multinomial draws by the targets, given that all shards together meet them (and
that no document is used too often). A slot's number in its source is mapped
through the source's pseudorandom permutation of its block numbers, anew in each
epoch, and slots meet blocks by (source, block).

What is sorted and summed are rows of hashes and sizes, equal ones as one row
with a count; positions come from two sums, over buckets and within each, whose
number grows with the rows. Texts move once to meet their positions, and their
pieces once to meet in blocks.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ccengine.llm.common import NOT_SPACE, fingerprint, pick, read
from ccengine.plans.checkpoints import cut, cut_observed


@dataclass
class Mix:
    """documents: a row for each row of the input with size, source_size, target and taken.
    blocks: a row for each slot: shard, slot, source, block, epoch, doc_ids, doc_words, n_words, text.
    sources: source, rank, weight, source_size, target, n_blocks, n_slots.
    """

    documents: DataFrame
    blocks: DataFrame
    sources: DataFrame


def word_count(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(NOT_SPACE)).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = (1, 2, 3), max_epochs: int = 3) -> DataFrame:
    """sizes(source, source_size) with the weights by rank of code points (null last), and targets.

    Targets share the sum of all sizes by weight; none exceeds max_epochs times
    its source's size. What is above is shared again by weight, which ends at
    target = min(weight * level, cap) for one level. With the sources in order
    of cap / weight, the level is the largest of (total - caps before) /
    (weights from here on). One row a source is all that meets in a task here.
    """
    ranked = sizes.withColumn("rank", F.row_number().over(W.orderBy(F.col("source").asc_nulls_last())) - 1)
    weight = F.element_at(F.array(*(F.lit(w) for w in weights)), (F.col("rank") % len(weights) + 1).cast("int"))
    ranked = ranked.withColumn("weight", weight.cast("long")).withColumn("cap", F.col("source_size") * max_epochs)
    everything = W.partitionBy()
    before = W.orderBy(F.col("cap") / F.col("weight"), "rank").rowsBetween(W.unboundedPreceding, -1)
    nil = F.lit(0).cast("long")
    level = (F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), nil)) / (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), nil))
    leveled = ranked.withColumn("level", level).withColumn("level", F.max("level").over(everything))
    return leveled.select("source", "rank", "weight", "source_size", F.least(F.col("weight") * F.col("level"), F.col("cap").cast("double")).alias("target"))


def permuted(i: Column, n: Column, *key: Column, rounds: int = 24, back: bool = False) -> Column:
    """Swap-or-not shuffle: a pseudorandom permutation of 0..n-1 for each key, for any n; back gives its inverse."""
    def step(x: Column, r: Column) -> Column:
        partner = F.pmod(F.pmod(F.xxhash64(F.lit(1), r, *key), n) - x, n)
        swap = F.xxhash64(F.lit(2), r, F.greatest(x, partner), *key).bitwiseAND(F.lit(1)) == 1
        return F.when(swap, partner).otherwise(x)

    return F.aggregate(F.sequence(*((F.lit(rounds), F.lit(1)) if back else (F.lit(1), F.lit(rounds)))), i.cast("long"), step)


def slot_plan(sources: DataFrame, max_epochs: int, block_words: int, seed: int) -> DataFrame:
    """sources(s, source_size, target, ...) with n_blocks, n_slots, and the words that the last slot takes of its block.

    Whole epochs first, then as many blocks of the next one's order as reach the
    target; the source's short last block may be among them.
    """
    size, b = F.col("source_size"), F.lit(block_words)
    want = F.least(F.round("target").cast("long"), size * max_epochs)
    out = sources.withColumns({"n_blocks": F.ceil(size / b).cast("long"), "epochs": F.when(size > 0, F.floor(want / size)).otherwise(F.lit(0).cast("long"))})
    out = out.withColumn("rest", want - F.col("epochs") * size).withColumn("lack", F.col("n_blocks") * b - size)
    short = F.when(F.col("rest") > 0, permuted(F.col("n_blocks") - 1, F.col("n_blocks"), F.lit(seed), F.xxhash64("s"), F.col("epochs"), back=True))
    out = out.withColumns({"short": short, "more": F.ceil(F.col("rest") / b).cast("long")})
    out = out.withColumn("more", F.when(F.col("short") < F.col("more"), F.ceil((F.col("rest") + F.col("lack")) / b).cast("long")).otherwise(F.col("more")))
    before = (F.col("more") - 1) * b - F.when(F.col("short") < F.col("more") - 1, F.col("lack")).otherwise(F.lit(0))
    last = F.when(F.col("rest") > 0, F.col("rest") - before)
    return out.withColumns({"n_slots": F.col("epochs") * F.col("n_blocks") + F.col("more"), "last_words": last}).drop("epochs", "rest", "lack", "short", "more")


def _many(frame: DataFrame, count: str, name: str, tasks: int) -> DataFrame:
    """A row for each number below a row's count, as column name, made by many tasks however large one count is."""
    chunk = 1 << 12
    chunks = frame.where(F.col(count) > 0).withColumn("part_", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col(count) - 1) / chunk)))).repartition(tasks, *frame.columns[:3], "part_")
    return chunks.withColumn(name, F.explode(F.sequence(F.col("part_") * chunk, F.least(F.col("part_") * chunk + chunk, F.col(count)) - 1))).drop("part_")


def mix_sources(docs: DataFrame, weights: tuple[int, ...] = (1, 2, 3), max_epochs: int = 3, block_words: int = 128, shard_blocks: int = 4096, bucket_rows: int = 250_000, seed: int = 7, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> Mix:
    """Mix all rows of docs.

    Words are runs of non-space characters; a null or blank text has none and
    is never taken. All rows without a source are one source, last in order.
    Rows that repeat an id are rows of their own. Order within a source is by
    hash of id and text; equal rows may stand in any order. A source's last
    block may be short, and its last slot may take the beginning of a block
    only. No block is used more than max_epochs times, so no document either.
    Every shard but the last has shard_blocks slots. Extra columns are ignored;
    empty tables give empty tables. The same rows and seed give the same mix.
    """
    text = F.coalesce("text", F.lit(""))
    row = fingerprint(F.col("doc_id"), text)
    rows = pick(docs, doc_id=id_col, source=source_col, text=text_col).select("doc_id", "source", text.alias("text"), row[0].alias("r1"), row[1].alias("r2"))
    # Nulls of source take part in joins as a value.
    rows = rows.withColumn("s", F.struct(F.col("source").isNull().alias("none"), F.coalesce("source", F.lit("")).alias("name"))).drop("source")
    key, nil, tasks = ["s", "r1", "r2"], F.lit(0).cast("long"), int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    light = rows.select(*key, "doc_id", word_count(F.col("text")).alias("size")).groupBy(*key, "doc_id", "size").agg(F.count(F.lit(1)).alias("copies"))
    light, seen = cut_observed(light, rows=F.count(F.lit(1)), copies=F.coalesce(F.max("copies"), F.lit(0)))
    bits = min(30, max(8, (seen["rows"] // bucket_rows).bit_length()))
    light = light.withColumn("bucket", F.call_function("shiftrightunsigned", "r1", F.lit(64 - bits)).cast("int"))
    named = F.when(~F.col("s.none"), F.col("s.name"))

    sums = cut(light.groupBy("s", "bucket").agg(F.sum(F.col("size") * F.col("copies")).alias("words")))
    sizes = sums.groupBy("s").agg(F.sum("words").alias("source_size")).withColumn("source", named)
    targets = source_targets(sizes.select("source", "source_size"), weights, max_epochs)
    targets = targets.withColumn("s", F.struct(F.col("source").isNull().alias("none"), F.coalesce("source", F.lit("")).alias("name")))
    planned = slot_plan(targets, max_epochs, block_words, seed)
    ahead = F.coalesce(F.sum("n_slots").over(W.orderBy("rank").rowsBetween(W.unboundedPreceding, -1)), nil)
    keyed, all_slots = cut_observed(planned.withColumn("ahead", ahead), n=F.coalesce(F.sum("n_slots"), nil))

    # Slots: split in two steps, so that a large source's slots are made by many tasks.
    slots = _many(keyed.select("s", "n_blocks", "n_slots", "last_words", "ahead"), "n_slots", "i", tasks)
    name, epoch = F.xxhash64("s"), F.floor(F.col("i") / F.col("n_blocks")).cast("long")
    # coalesce: what can't be null needs no filter before the joins, which would permute each slot once more.
    spot = F.coalesce(permuted(F.pmod("i", "n_blocks"), F.col("n_blocks"), F.lit(seed), name, epoch), nil)
    part = F.when(F.col("i") == F.col("n_slots") - 1, F.col("last_words"))
    # Named g: a second i would be taken for the first one inside the permutation's function.
    slots = slots.select("s", (F.col("ahead") + F.col("i")).alias("g"), epoch.alias("epoch"), spot.alias("block"), part.alias("part"))

    # Where each row lies in its source's stream; copies of a row follow one another.
    so_far = W.partitionBy("s").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)
    starts = sums.select("s", "bucket", F.coalesce(F.sum("words").over(so_far), nil).alias("base"))
    inside = W.partitionBy("s", "bucket").orderBy("r1", "r2", "doc_id", "size").rowsBetween(W.unboundedPreceding, -1)
    local = light.withColumn("local", F.coalesce(F.sum(F.col("size") * F.col("copies")).over(inside), nil))
    spots = local.join(starts, ["s", "bucket"]).select(*key, "doc_id", "size", "copies", (F.col("base") + F.col("local")).alias("start"))
    if seen["copies"] > 1:
        once = spots.where("copies = 1")
        again = _many(spots.where("copies > 1"), "copies", "k", tasks).withColumn("start", F.col("start") + F.col("k") * F.col("size"))
        spots = once.unionByName(again.select(*once.columns))
    spots = cut(spots)

    first, last = F.floor(F.col("start") / block_words), F.floor((F.col("start") + F.col("size") - 1) / block_words)
    held = F.when(F.col("size") > 0, F.sequence(first, last))
    lo = F.greatest(F.col("start"), F.col("block") * block_words)
    words = F.least(F.col("start") + F.col("size"), (F.col("block") + 1) * block_words) - lo
    some = F.least(F.greatest(F.col("block") * block_words + F.col("part") - lo, nil), words)
    uses = slots.groupBy("s", "block").agg(F.count(F.when(F.col("part").isNull(), 1)).alias("uses"), F.max("part").alias("part"))
    pieces = spots.select("s", "r1", "r2", "doc_id", "size", "start", F.explode_outer(held).alias("block"))
    # The hints here and below: slots are estimated by their chunks' bytes, and would be broadcast although they grow with the words.
    used = pieces.hint("merge").join(uses.hint("merge"), ["s", "block"], "left").withColumn("used", words * F.coalesce("uses", nil) + F.coalesce(some, nil))
    taken = used.groupBy("s", "r1", "r2", "doc_id", "size", "start").agg(F.coalesce(F.sum("used"), nil).alias("taken"))
    documents = taken.join(keyed.select("s", "source_size", "target"), "s").select("doc_id", "size", "source_size", "target", "taken")

    # The blocks with their words: each text is split once, its pieces are cut from that, and each block's pieces meet.
    # Words are separated by one space in blocks. The generator keeps the split from being done for each piece.
    placed = spots.where("size > 0").select(*key, "size", "start", "copies")
    met = rows.select(*key, "doc_id", "text").join(placed.drop("copies"), key) if seen["copies"] <= 1 else (
        rows.select(*key, "doc_id", "text").join(placed.where("copies = 1").drop("copies"), key)
        .unionByName(rows.select(*key, "doc_id", "text").join(placed.where("copies > 1").select(*key).distinct(), key, "left_semi").dropDuplicates(key).join(placed.where("copies > 1").drop("copies"), key))
    )
    full = met.select("s", "doc_id", "start", "size", F.explode(F.array(F.regexp_extract_all("text", F.lit(NOT_SPACE), F.lit(0)))).alias("w"))

    def piece(block: Column) -> Column:
        lo = F.greatest(F.col("start"), block * block_words)
        words = F.least(F.col("start") + F.col("size"), (block + 1) * block_words) - lo
        said = F.array_join(F.slice("w", (lo - F.col("start") + 1).cast("int"), words.cast("int")), " ")
        return F.struct(block.alias("block"), F.struct(lo.alias("lo"), F.col("doc_id").alias("doc_id"), words.alias("words"), said.alias("said")).alias("p"))

    # explode_outer: else the optimizer makes the pieces once more, to drop empty lists of them.
    stuff = full.select("s", F.explode_outer(F.transform(F.sequence(first, last), piece)).alias("x")).select("s", "x.block", "x.p")
    made = stuff.groupBy("s", "block").agg(F.array_sort(F.collect_list("p")).alias("p"))
    at = permuted(F.col("g"), F.lit(max(all_slots["n"], 1)).cast("long"), F.lit(seed + 1))
    ordered = slots.withColumn("at", F.coalesce(at, nil)).drop("g")

    def trimmed(x: Column) -> Column:
        left = F.least(F.greatest(F.col("block") * block_words + F.col("part") - x["lo"], nil), x["words"])
        said = F.array_join(F.slice(F.split(x["said"], " "), 1, left.cast("int")), " ")
        return F.struct(x["lo"].alias("lo"), x["doc_id"].alias("doc_id"), left.alias("words"), said.alias("said"))

    p = F.when(F.col("part").isNull(), F.col("p")).otherwise(F.filter(F.transform("p", trimmed), lambda x: x["words"] > 0))
    blocks = ordered.hint("merge").join(made.hint("merge"), ["s", "block"]).withColumn("p", p).select(
        F.floor(F.col("at") / shard_blocks).alias("shard"), F.pmod("at", F.lit(shard_blocks)).alias("slot"), named.alias("source"), "block", "epoch",
        F.col("p.doc_id").alias("doc_ids"), F.col("p.words").alias("doc_words"),
        F.aggregate("p.words", nil, lambda a, x: a + x).alias("n_words"), F.array_join("p.said", " ").alias("text"),
    )
    return Mix(documents, blocks, keyed.select("source", "rank", "weight", "source_size", "target", "n_blocks", "n_slots"))


def op3_mixing(spark, sf_dir: str) -> DataFrame:
    return mix_sources(read(spark, sf_dir, "documents").select("doc_id", "source", "text")).documents
