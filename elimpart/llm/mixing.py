"""Mixing sources to target weights: fixed-length blocks, drawn counts, permuted block numbers, a join by block.

All of it is built-in functions; there is no Python on the executors.

1. Each source's documents, in a hashed order, are one long stream of words, cut into blocks of BLOCK words (the last
   may be shorter). A document's place in the stream is a prefix sum of two levels: within the ranges of a range
   partition, and over the ranges.
2. A source's target in words gives the number of slots that it fills: whole passes over its blocks, then as many
   blocks of one more pass as hold the rest, the last of them cut to the words still wanted. So every source's words
   are its target to the word, however small it is. The output is a row of slots, SHARD to a shard.
3. For each shard the counts of the sources are drawn: a multinomial draw, one uniform number a slot, with the sources'
   shares of all slots. The draws of all shards together miss a source's slots by about their square root; that surplus,
   taken from pseudorandom places, is dealt, slot by slot, to the sources that were drawn too seldom.
4. A source's slots are numbered through all shards; number r means pass r div blocks, and within a pass the number is
   sent through that pass's own pseudorandom permutation of the block numbers (swap-or-not, exact on any size).
5. Slots and documents meet in a join on source and block number.

No block is taken more than CAP times, as targets are CAP x size at most.

Defined cases: a null text has size 0; null is a source of its own, after all others; documents of size 0 are taken 0
times; repeated rows are documents each; a corpus without words has no slots; an empty table gives no rows. Equal
column names are replaced. Same rows and seed, same mix (of equal rows any may be the one that is taken more often).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .storage import keep, without

BLOCK = 64
SHARD = 4096
CAP = 3
ROUNDS = 12
SEED = 17
WORD = r"[^\x20\x09-\x0D]+"

#: Cells in which a drawn number's source is looked up; shards in a group of the prefix sums over shards; slots a task makes.
CELLS, GROUP, TASK = 1024, 1024, 1 << 16
#: Up to this many sources the table of sources is broadcast; beyond, the same equi-joins shuffle.
BROADCAST_SOURCES = 10_000


def sized(docs: DataFrame) -> DataFrame:
    """docs with size, the number of words of the text."""
    return without(docs, "size").select("*", F.coalesce(F.regexp_count(F.col("text").cast("string"), F.lit(WORD)), F.lit(0)).cast("long").alias("size"))


def targets(sizes: DataFrame) -> DataFrame:
    """source, source_size, weight, target of the sums in `sizes` (source, source_size), a row a source.

    Water level: sources by CAP * size / weight ascending are at their cap as long as that ratio is below the level
    that the rest of the total gives the rest of the weights. All is a few windows over one row a source.
    """
    by = Window.orderBy(F.col("source").asc_nulls_last())
    rows = sizes.select("source", F.col("source_size").cast("long").alias("source_size"), (F.pmod(F.row_number().over(by) - 1, F.lit(3)) + 1).cast("double").alias("weight"))
    cap = F.col("source_size") * float(CAP)
    up = Window.orderBy(cap / F.col("weight"), F.col("source").asc_nulls_last())
    before, all_rows = up.rowsBetween(Window.unboundedPreceding, -1), up.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    rest = F.sum("source_size").over(all_rows) - F.coalesce(F.sum(cap).over(before), F.lit(0.0))
    left = F.sum("weight").over(all_rows) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    level = rest / left
    rows = rows.withColumn("level", level).withColumn("full", cap <= F.col("weight") * F.col("level"))
    first = F.first(F.when(~F.col("full"), F.col("level")), True).over(all_rows)
    return rows.select("source", "source_size", "weight", F.when(F.col("full"), cap).otherwise(F.col("weight") * first).alias("target"))


def _streams(docs: DataFrame) -> DataFrame:
    """docs (row, src, h, size, ...) with `first`, the number of the first word in its source's stream.

    The order is by h and doc_id; row comes last, so that equal rows spread over ranges like any others.
    """
    order = ["h", "doc_id", "row"]
    ranged = keep(docs.repartitionByRange("src", *order).withColumn("range", F.spark_partition_id()))
    before = Window.partitionBy("src").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    offset = ranged.groupBy("src", "range").agg(F.sum("size").alias("s")).select("src", "range", F.coalesce(F.sum("s").over(before), F.lit(0)).alias("offset"))
    inside = F.coalesce(F.sum("size").over(Window.partitionBy("range", "src").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return ranged.withColumn("inside", inside).join(F.broadcast(offset), ["src", "range"]).withColumn("first", F.col("offset") + F.col("inside")).drop("inside", "offset", "range")


def permuted(x: Column, n: Column, key: Column, back: bool = False) -> Column:
    """The swap-or-not permutation of 0 .. n - 1 that `key` names, at x; with back, its inverse (the rounds undo themselves)."""
    def swap(at: Column, k: Column) -> Column:
        partner = F.pmod(F.pmod(F.xxhash64(key, k), n) - at, n)
        return F.when(F.pmod(F.xxhash64(key, k, F.greatest(at, partner)), F.lit(2)) == 1, partner).otherwise(at)

    return F.aggregate(F.sequence(*((F.lit(ROUNDS), F.lit(1), F.lit(-1)) if back else (F.lit(1), F.lit(ROUNDS)))), x, swap)


def _few(df: DataFrame, n: int) -> DataFrame:
    return F.broadcast(df) if n <= BROADCAST_SOURCES else df


def _pass_key(turn: Column, seed: int = SEED) -> Column:
    return F.xxhash64(F.lit(seed), F.col("src"), turn)


def _slots(goal: DataFrame) -> DataFrame:
    """goal (src, source_size, target) with blocks, slots, cut (words of the last slot) and low (slots of the sources before)."""
    size, want = F.col("source_size"), F.round("target").cast("long")
    rows = goal.withColumn("blocks", F.ceil(size / F.lit(BLOCK)).cast("long"))
    turns = F.when(size > 0, F.floor(want / size)).otherwise(0).cast("long")
    rows = rows.withColumn("turns", turns).withColumn("rest", want - F.col("turns") * size).withColumn("less", F.col("blocks") * BLOCK - size)
    # where the short block comes in the last, incomplete pass
    rows = rows.withColumn("at", F.when(F.col("blocks") > 0, permuted(F.col("blocks") - 1, F.col("blocks"), _pass_key(F.col("turns")), back=True)).otherwise(0))
    whole = F.ceil(F.col("rest") / F.lit(BLOCK)).cast("long")
    rows = rows.withColumn("extra", F.when(F.col("at") < whole, F.ceil((F.col("rest") + F.col("less")) / F.lit(BLOCK)).cast("long")).otherwise(whole))
    before = F.lit(BLOCK) * (F.col("extra") - 1) - F.when(F.col("at") < F.col("extra") - 1, F.col("less")).otherwise(0)
    rows = rows.withColumn("cut", F.when(F.col("extra") > 0, F.col("rest") - before).otherwise(BLOCK).cast("int")).withColumn("slots", F.col("turns") * F.col("blocks") + F.col("extra"))
    before = Window.orderBy("src").rowsBetween(Window.unboundedPreceding, -1)
    return rows.withColumn("low", F.coalesce(F.sum("slots").over(before), F.lit(0))).drop("turns", "rest", "less", "at", "extra")


def draw(spark, plan: DataFrame, slots: int, sources: int = 1, shard: int = SHARD, seed: int = SEED) -> DataFrame:
    """shard, slot, src, block, pass, cut (words that the slot holds at most) of every slot. plan: src, blocks, slots, cut, low."""
    plan = plan.filter("slots > 0")
    width = max(1, -(-slots // CELLS))
    cells = plan.select("src", "low", "slots", F.explode(F.sequence(F.floor(F.col("low") / width), F.floor((F.col("low") + F.col("slots") - 1) / width))).alias("cell"))
    number = F.pmod(F.xxhash64(F.lit(seed), F.col("id")), F.lit(max(1, slots)))
    drawn = spark.range(slots).select(F.floor(F.col("id") / F.lit(shard)).cast("long").alias("shard"), number.alias("u")).withColumn("cell", F.floor(F.col("u") / width))
    drawn = drawn.join(_few(cells, sources), "cell").filter((F.col("u") >= F.col("low")) & (F.col("u") < F.col("low") + F.col("slots")))
    counts = keep(drawn.groupBy("shard", "src").agg(F.count("*").alias("n")).withColumn("group", F.floor(F.col("shard") / GROUP)))
    # a source's slots in earlier shards: over groups of shards, then within the group
    past = lambda *by: Window.partitionBy(*by).rowsBetween(Window.unboundedPreceding, -1)
    groups = counts.groupBy("src", "group").agg(F.sum("n").alias("s")).select("src", "group", F.coalesce(F.sum("s").over(past("src").orderBy("group")), F.lit(0)).alias("base"))
    inside, lead = (F.coalesce(F.sum("n").over(w), F.lit(0)) for w in (past("src", "group").orderBy("shard"), past("shard").orderBy("src")))
    rows = counts.withColumn("inside", inside).withColumn("lead", lead).join(groups, ["src", "group"])
    rows = rows.repartition(max(1, -(-slots // TASK)), "shard")  # few rows here, a slot each below
    rows = rows.select("shard", "src", "lead", (F.col("base") + F.col("inside")).alias("earlier"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1)).alias("j"))
    rows = rows.select("shard", (F.col("lead") + F.col("j")).alias("slot"), "src", (F.col("earlier") + F.col("j")).alias("r"))
    # what was drawn beyond a source's slots goes to the sources that lack some, number by number
    total = plan.select("src", "slots").join(counts.groupBy("src").agg(F.sum("n").alias("got")), "src", "left").withColumn("got", F.coalesce("got", F.lit(0)))
    every = Window.orderBy("src").rowsBetween(Window.unboundedPreceding, -1)
    over, under = F.greatest(F.col("got") - F.col("slots"), F.lit(0)), F.greatest(F.col("slots") - F.col("got"), F.lit(0))
    total = keep(total.select("src", "slots", "got", F.coalesce(F.sum(over).over(every), F.lit(0)).alias("over"), under.alias("lack"), F.coalesce(F.sum(under).over(every), F.lit(0)).alias("under")))
    lacking = total.filter("lack > 0").select(F.col("src").alias("to"), "got", "under", F.explode(F.sequence(F.lit(0).cast("long"), F.col("lack") - 1)).alias("j")).select("to", (F.col("under") + F.col("j")).alias("k"), (F.col("got") + F.col("j")).alias("new"))
    rows = rows.join(_few(total.select("src", "slots", "got", "over"), sources), "src")
    # which of its numbers a source drawn too often gives away is drawn too, so that no shard loses more than others
    rows = rows.withColumn("r", F.when(F.col("got") > F.col("slots"), permuted(F.col("r"), F.col("got"), _pass_key(F.lit(-1), seed))).otherwise(F.col("r")))
    rows = keep(rows.select("shard", "slot", "src", "r", "slots", "over"))
    fits = rows.filter("r < slots").select("shard", "slot", "src", "r")
    dealt = rows.filter("r >= slots").withColumn("k", F.col("over") + F.col("r") - F.col("slots")).join(lacking, "k").select("shard", "slot", F.col("to").alias("src"), F.col("new").alias("r"))
    rows = fits.unionByName(dealt).join(_few(plan.select("src", "blocks", "slots", "cut"), sources), "src")
    turn = F.floor(F.col("r") / F.col("blocks")).cast("long")
    block = permuted(F.col("r") - turn * F.col("blocks"), F.col("blocks"), _pass_key(turn, seed))
    return rows.select("shard", "slot", "src", block.alias("block"), turn.alias("pass"), F.when(F.col("r") == F.col("slots") - 1, F.col("cut")).otherwise(BLOCK).alias("cut"))


def _prepared(docs: DataFrame, extra: list[str]) -> tuple[DataFrame, DataFrame, int, int, DataFrame]:
    """Documents with row and src, the plan by source, the numbers of slots and sources, and row and the extra columns."""
    key = F.xxhash64(F.col("doc_id").cast("string"), F.xxhash64(F.col("text").cast("string")))
    whole = keep(sized(docs).select("doc_id", F.col("source").cast("string").alias("source"), "size", key.alias("h"), F.monotonically_increasing_id().alias("row"), *extra))
    small = whole.drop(*extra)
    goal = targets(small.groupBy("source").agg(F.sum("size").alias("source_size")))
    goal = keep(_slots(goal.withColumn("src", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())))))
    n, slots = goal.agg(F.count("*"), F.coalesce(F.sum("slots"), F.lit(0))).head()
    goal = _few(goal, n)
    here = small.join(goal.select("source", "src", "source_size", "target"), small["source"].eqNullSafe(goal["source"])).drop(goal["source"])
    return here, goal, slots, n, whole.select("row", *extra)


def _pieces(streams: DataFrame, *carry: Column) -> DataFrame:
    """A row for each document and block that it reaches into: start (in the stream) and words of the piece, and `carry`, made of both."""
    end = F.col("first") + F.col("size")

    def piece(block: Column) -> Column:
        start = F.greatest(F.col("first"), block * BLOCK)
        words = F.least(end, (block + 1) * BLOCK) - start
        return F.struct(block.alias("block"), start.alias("start"), words.alias("words"), *[c(start, words) for c in carry])

    blocks = F.sequence(F.floor(F.col("first") / BLOCK), F.floor((end - 1) / BLOCK))
    return streams.filter(F.col("size") > 0).select("row", "src", F.inline(F.transform(blocks, piece)))


def mix(docs: DataFrame, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, size, source, source_size, target, taken (words that the mix takes, repeats counted) and slots (in which it has words) of every row.

    Columns of docs named in `carry` follow, such as the text. They move once, in the last join.
    """
    here, goal, slots, sources, carried = _prepared(docs, list(carry))
    streams = keep(_streams(here))
    whole, part = F.count_if(F.col("cut") == BLOCK).alias("times"), F.max(F.when(F.col("cut") < BLOCK, F.col("cut"))).alias("cut")
    uses = draw(docs.sparkSession, goal, slots, sources).groupBy("src", "block").agg(whole, part)
    place = F.col("start") - F.col("block") * BLOCK
    held = F.when(F.col("cut").isNull(), 0).otherwise(F.greatest(F.least(place + F.col("words"), F.col("cut")) - place, F.lit(0)))
    used = _pieces(streams).join(uses, ["src", "block"]).groupBy("row").agg(F.sum(F.col("words") * F.col("times") + held).alias("taken"), F.sum(F.col("times") + (held > 0).cast("long")).alias("slots"))
    out = streams.join(used, "row", "left")
    if carry:
        out = out.join(carried, "row")
    number = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return out.select("doc_id", "size", "source", "source_size", "target", number("taken"), number("slots"), *carry)


def mixed_blocks(docs: DataFrame) -> DataFrame:
    """The mix itself: shard, slot, source and the words of the block as text, a row a slot. Blocks of words are joined to slots by number."""
    here, goal, slots, sources, texts = _prepared(docs, ["text"])
    words = F.regexp_extract_all(F.col("text").cast("string"), F.lit(WORD), 0)
    streams = _streams(here).join(texts, "row").withColumn("list", words)
    part = lambda start, n: F.slice(F.col("list"), (start - F.col("first") + 1).cast("int"), n.cast("int")).alias("part")
    pieces = _pieces(streams, part).groupBy("src", "block").agg(F.array_sort(F.collect_list(F.struct("start", "row", "part"))).alias("parts"))
    blocks = pieces.select("src", "block", F.flatten(F.transform("parts", lambda x: x["part"])).alias("list"))
    taken = draw(docs.sparkSession, goal, slots, sources).join(blocks, ["src", "block"]).join(goal.select("src", "source"), "src")
    return taken.select("shard", "slot", "source", F.array_join(F.slice("list", F.lit(1), F.col("cut")), " ").alias("words"))
