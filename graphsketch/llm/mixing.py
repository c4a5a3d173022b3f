"""Mixing sources to target weights by Sainte-Laguë apportionment.

Everything here is DataFrame expressions.  Sizes are words.  Sources, in code
point order with null last, weigh 1, 2, 3 and so on in turn; a target is the
source's share of all words, at most ``most_repeats`` times its own words, with
the excess shared again by weight.  The total is cut into blocks of
``block_words`` words.  Blocks go to sources, and a source's blocks to its
shards (documents dealt by a seeded hash), by highest quotients with odd
divisors.  A shard lays its documents end to end in seeded order, as often as
needed, and gives its first blocks, so a document is taken whole a number of
times, and the one at the end in part.  What exceeds ``most_repeats`` times a
shard's words is dealt to the source's other shards in proportion to their room,
word by word.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphsketch.llm.common import document_columns, word_count
from graphsketch.plans.durable import materialize

BLOCK_WORDS = 64
SHARD_DOCS = 1024
MOST_REPEATS = 3


def source_targets(sizes: DataFrame, source_col: str = "source", cycle: int = 3, most_repeats: int = MOST_REPEATS) -> DataFrame:
    """``(source, source_size, target)`` from rows ``(source, size)``.

    With shares set by a level L, targets are ``min(most_repeats * size, L *
    weight)``: sources in the order of their cap per weight reach the cap one
    after the other, and the level of the first prefix whose next source stays
    below its cap is the one wanted.
    """
    totals = sizes.groupBy(F.col(source_col).alias("source")).agg(F.sum("size").alias("source_size"))
    # one row per source from here on
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weighed = totals.withColumn("weight", ((F.row_number().over(by_name) - 1) % cycle + 1).cast("long"))
    cap = F.col("source_size") * most_repeats
    by_cap = Window.orderBy((cap / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    rest, everything = by_cap.rowsBetween(Window.currentRow, Window.unboundedFollowing), Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing).orderBy(F.lit(0))
    ranked = (
        weighed.withColumn("cap", cap)
        .withColumn("all_size", F.sum("source_size").over(everything))
        .withColumn("open_weight", F.sum("weight").over(rest))
        .withColumn("full", F.sum("cap").over(by_cap.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("cap"))
        .withColumn("level", (F.col("all_size") - F.col("full")) / F.col("open_weight"))
    )
    fits = F.col("level") * F.col("weight") <= F.col("cap")
    level = F.min_by(F.when(fits, F.col("level")), F.when(fits, F.col("cap") / F.col("weight"))).over(everything)
    return ranked.withColumn("level", level).select("source", "source_size", "weight", F.least(F.col("cap").cast("double"), F.col("level") * F.col("weight")).alias("target"))


def apportion(parts: DataFrame, share: str, seats: Column, within: list[str], order: list[str]) -> DataFrame:
    """Adds ``quota``: ``seats`` dealt among the rows of each group by highest quotients share / (2k + 1).

    With the divisor d, a row gets ``round(share / d)`` seats; taking d once a
    little too large and once a little too small brackets the result, and only
    the quotients in between (about one per row) are ranked.
    """
    group, total = Window.partitionBy(*within), F.sum(share).over(Window.partitionBy(*within))
    n = F.count("*").over(group)
    lo = F.floor(F.col(share) * F.greatest(F.lit(0.0), F.col("__seats") - n / 2) / F.col("__total") + 0.5)
    hi = F.floor(F.col(share) * (F.col("__seats") + n / 2) / F.col("__total") + 0.5)
    base = parts.withColumn("__seats", seats.cast("double")).withColumn("__total", total)
    base = base.withColumn("__lo", F.when((F.col("__total") > 0) & (F.col(share) > 0), F.greatest(F.lit(0), lo - 1)).otherwise(0).cast("long"))
    base = base.withColumn("__hi", F.when((F.col("__total") > 0) & (F.col(share) > 0), hi + 1).otherwise(0).cast("long"))
    base = base.withColumn("__left", F.col("__seats").cast("long") - F.sum("__lo").over(group))
    tried = base.withColumn("__k", F.explode_outer(F.expr("CASE WHEN __hi > __lo THEN sequence(__lo, __hi - 1) END")))
    quotient = F.col(share) / (2 * F.col("__k") + 1)
    ranked = tried.withColumn("__rank", F.row_number().over(Window.partitionBy(*within).orderBy(quotient.desc_nulls_last(), *[F.col(c).asc_nulls_last() for c in order])))
    won = ((F.col("__rank") <= F.col("__left")) & F.col("__k").isNotNull()).cast("long")
    keys = list(dict.fromkeys([*within, *order]))
    rest = [c for c in parts.columns if c not in keys]
    return ranked.groupBy(*keys).agg(*[F.first(c).alias(c) for c in rest], (F.first("__lo") + F.sum(won)).alias("quota"))


def within_room(dealt: DataFrame, most_repeats: int) -> DataFrame:
    """``dealt`` with ``owed`` at most ``most_repeats * cell_size``; the rest goes to the source's cells with room, none is lost while there is any."""
    whole = Window.partitionBy("q_source")
    cap = F.col("cell_size") * most_repeats
    room = F.greatest(F.lit(0), cap - F.col("owed"))
    roomy = (
        dealt.withColumn("__room", room)
        .withColumn("__all", F.sum("__room").over(whole))
        .withColumn("__moved", F.least(F.sum(F.greatest(F.lit(0), F.col("owed") - cap)).over(whole), F.col("__all")))
        .withColumn("__upto", F.sum("__room").over(whole.orderBy("q_shard").rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    )
    # differences of whole parts: they add up to what is moved, and none exceeds its room
    part = "CAST(__moved AS DECIMAL(18, 0)) * CAST({} AS DECIMAL(19, 0)) DIV __all"
    extra = F.when(F.col("__all") > 0, F.expr(f"({part.format('__upto')}) - ({part.format('__upto - __room')})")).otherwise(0)
    return roomy.withColumn("owed", (F.least("owed", cap) + extra).cast("long")).select(*dealt.columns)


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", block_words: int = BLOCK_WORDS, shard_docs: int = SHARD_DOCS, most_repeats: int = MOST_REPEATS, seed: int = 0) -> DataFrame:
    """``(doc_id, body, size, source, source_size, target, taken)``, one row per row of ``docs``.

    ``taken`` words of the document enter the mix, ``taken / size`` times the
    text, never above ``most_repeats``.  A null or empty text has size 0 and is
    never taken.  Null is a source of its own, the last.  Repeated rows are
    documents like all others.  Reruns agree: order and shards hang on hashes
    of the id, the text and the seed alone.  An empty table gives no rows; other
    columns of ``docs`` are ignored.
    """
    text = F.col(f"`{text_col}`").cast("string")
    sized = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.xxhash64(text).alias("body"), word_count(text).alias("size"), F.col(f"`{source_col}`").cast("string").alias("source"))
    sized = materialize(sized, "mix-sizes")
    shards = max(1, -(-sized.count() // shard_docs))
    turn = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col("doc_id").cast("string"), F.col("body").cast("string"), F.lit(""))))
    sized = sized.withColumn("turn", turn).withColumn("shard", F.pmod(F.conv(F.substring("turn", 1, 13), 16, 10).cast("long"), F.lit(shards)).cast("int"))
    cells = sized.groupBy("source", "shard").agg(F.sum("size").alias("size"))
    targets = source_targets(cells, most_repeats=most_repeats)
    blocks = F.sum("source_size").over(Window.partitionBy("one")) / block_words
    quotas = apportion(targets.withColumn("one", F.lit(1)), "target", F.round(blocks), ["one"], ["source"])
    quotas = quotas.select("source", "source_size", "target", F.col("quota").alias("blocks"))
    dealt = cells.join(quotas, cells["source"].eqNullSafe(quotas["source"])).select(cells["source"], "shard", "size", "source_size", "target", "blocks")
    dealt = apportion(dealt, "size", F.col("blocks"), ["source"], ["shard"])
    # a source short of one block rounds to its target in one shard, not to nothing
    owed = F.when(F.col("blocks") > 0, F.col("quota") * block_words).otherwise(F.when(F.row_number().over(Window.partitionBy("source").orderBy(F.desc("size"), "shard")) == 1, F.round("target")).otherwise(0))
    dealt = dealt.select(F.col("source").alias("q_source"), F.col("shard").alias("q_shard"), F.col("size").alias("cell_size"), "source_size", "target", owed.cast("long").alias("owed"))
    dealt = materialize(within_room(dealt, most_repeats), "mix-quotas")
    placed = sized.join(dealt, sized["source"].eqNullSafe(F.col("q_source")) & (F.col("shard") == F.col("q_shard")))
    lane = Window.partitionBy("source", "shard").orderBy("turn", "size", "body").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    rounds = F.when(F.col("cell_size") > 0, F.floor(F.col("owed") / F.col("cell_size"))).otherwise(0)
    before = F.sum("size").over(lane) - F.col("size")
    partly = F.greatest(F.lit(0), F.least(F.col("size"), F.col("owed") - rounds * F.col("cell_size") - before))
    taken = F.least(F.col("size") * most_repeats, rounds * F.col("size") + partly).cast("long")
    return placed.select("doc_id", "body", "size", "source", "source_size", "target", taken.alias("taken"))


def mixed_documents(docs: DataFrame, seed: int = 0) -> DataFrame:
    """The mix itself in the columns of ``docs``: whole copies, and the leading words of a document taken in part.

    Rows that repeat id, text and source are one document here: a row of theirs
    enters as often as all of them are taken together, so the mix keeps to its
    plan.
    """
    source = F.col("source").cast("string")
    plan = mix(docs, seed=seed).groupBy("doc_id", "body", "source").agg(F.max("size").alias("__mx_size"), F.sum("taken").alias("__mx_taken"), F.count("*").alias("__mx_rows"))
    plan = materialize(plan.where("__mx_taken > 0").withColumnsRenamed({"doc_id": "__mx_id", "body": "__mx_body", "source": "__mx_source"}), "mix-plan")
    hashed = docs.withColumn("__mx_hash", F.xxhash64(F.col("text").cast("string")))
    joined = hashed.join(plan, F.col("doc_id").cast("long").eqNullSafe(F.col("__mx_id")) & (F.col("__mx_hash") == F.col("__mx_body")) & source.eqNullSafe(F.col("__mx_source")))
    if not plan.where("__mx_rows > 1").isEmpty():
        joined = joined.dropDuplicates(["__mx_id", "__mx_hash", "__mx_source"])
    copies = joined.withColumn("__mx_part", F.explode(F.expr("sequence(1L, CAST(ceil(__mx_taken / __mx_size) AS BIGINT))")))
    words = F.least(F.col("__mx_size"), F.col("__mx_taken") - (F.col("__mx_part") - 1) * F.col("__mx_size"))
    # cut behind words: each piece is a word with the white space before it
    head = F.concat_ws("", F.slice(F.split(F.col("text"), r"(?<=[^\x20\x09-\x0D])(?=[\x20\x09-\x0D])"), F.lit(1), words.cast("int")))
    return document_columns(copies.withColumn("text", F.when(words == F.col("__mx_size"), F.col("text")).otherwise(head)), docs)
