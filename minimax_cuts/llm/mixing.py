"""Mixing sources to target weights by Sainte-Lague apportionment of equal-token blocks.

Targets.  Sources in code-point order, null last, get the weights in turn; they
share ``share`` times all words, none more than ``repeats`` times its own size.
Whatever a full source leaves over is shared again by weight.  The sources that
end full are those with the smallest ratio of ceiling to weight, so one pass over
the sorted sources finds them; all sums are integers.

Quotas.  The sources that are not full share a house of as many seats as whole
blocks of ``block_words`` fit into their targets together.  A party of weight w
offers the quotients w/1, w/3, w/5, ...; the seats go to the highest ones, ties to
the smaller name.  The seats of a source go on to the groups of its shards and
from there to the shards, by the words in each, in the same way, so each level
hands out exactly what it was given.  A full source takes all its words
``repeats`` times and needs no seats.

Ranking does not need all quotients: a party's seats differ from its share of the
house by no more than its share of half the parties, so it is given those below
that range unseen and competes with the few within it, six for each party at most.

Selection.  Documents of a shard lie in seeded order on a ring of words; a quota
takes consecutive blocks from its start, round again if the quota is longer.
Each document's share of the taken stretch is its ``taken``.

Nothing but DataFrame functions runs.  Documents are ordered within a shard only,
which holds about ``shard_words`` words whatever its source holds; documents are
dealt by a seeded hash of id and text, so rows without an id spread like others.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import GAP, WORD, Scratch, text_of

WEIGHTS = (5, 2, 1)


def word_count(text):
    return F.regexp_count(text, F.lit(WORD)).cast("long")


def source_targets(sizes: DataFrame, weights=WEIGHTS, share_percent: int = 150, repeats: int = 2, block_words: int = 16) -> DataFrame:
    """``source, source_size, target, full, house`` from rows of ``source, size``.  One row per source: metadata-sized."""
    named = F.when(F.col("source").isNull(), 1).otherwise(0)
    everywhere = Window.partitionBy(F.lit(0))
    ordered = everywhere.orderBy(named, "source")
    total = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    total = total.withColumn("__place", F.row_number().over(ordered) - 1)
    weight = F.element_at(F.array(*[F.lit(w) for w in weights]), (F.col("__place") % len(weights) + 1).cast("int"))
    total = total.withColumn("__w", weight.cast("long")).withColumn("__cap", F.col("source_size") * repeats)
    # fullest first: of the sources from here on, is this one's ceiling under its part of what is left?
    by_ratio = everywhere.orderBy(F.col("__cap") / F.col("__w"), "__place")
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    total = (
        total.withColumn("__all", F.sum("source_size").over(everywhere) * share_percent)
        .withColumn("__left", F.col("__all") - 100 * F.coalesce(F.sum("__cap").over(before), F.lit(0)))
        .withColumn("__wleft", F.sum("__w").over(everywhere) - F.coalesce(F.sum("__w").over(before), F.lit(0)))
        .withColumn("__full", F.col("__cap") * 100 * F.col("__wleft") <= F.col("__left") * F.col("__w"))
    )
    # the sources not full share what the full ones leave
    rest = F.col("__all") - 100 * F.sum(F.when(F.col("__full"), F.col("__cap")).otherwise(0)).over(everywhere)
    rest_w = F.sum(F.when(F.col("__full"), 0).otherwise(F.col("__w"))).over(everywhere)
    target = F.when(F.col("__full"), F.col("__cap").cast("double")).otherwise(rest * F.col("__w") / (100 * rest_w))
    # whole blocks in what the sources that are not full share
    house = F.floor(rest / F.lit(100 * block_words)).cast("long")
    return total.select("source", "source_size", target.alias("target"), F.col("__full").alias("full"), house.alias("house"))


def apportion(cells: DataFrame, within: list[str], order: list[str], weight: str, house: str, seats: str) -> DataFrame:
    """``cells`` with their ``seats``: the ``house`` of each group ``within`` dealt by highest quotients of ``weight``, ties by ``order``."""
    group = Window.partitionBy(*within) if within else Window.partitionBy(F.lit(0))
    w, h = F.col(weight), F.col(house)
    parties = F.sum((w > 0).cast("long")).over(group)
    share = lambda n: F.floor(F.try_divide(w * n, F.sum(w).over(group)) + 0.5)
    # one off for ties, one for rounding
    low = F.when(w > 0, F.greatest(F.lit(0), share(h - parties / 2) - 2)).otherwise(0).cast("long")
    high = F.when(w > 0, F.greatest(F.lit(0), share(h + parties / 2)) + 1).otherwise(0).cast("long")
    cells = cells.withColumns({"__low": low, "__high": high})
    cells = cells.withColumn("__open", F.col(house) - F.sum("__low").over(group))
    turns = F.when(F.col("__high") > F.col("__low"), F.sequence(F.col("__low") + 1, F.col("__high"))).otherwise(F.array(F.lit(None).cast("long")))
    offers = cells.withColumn("__turn", F.explode(turns)).withColumn("__quotient", w / (2 * F.col("__turn") - 1))
    place = F.row_number().over(group.orderBy(F.col("__quotient").desc_nulls_last(), *order, "__turn"))
    offers = offers.withColumn("__won", (F.col("__turn").isNotNull() & (place <= F.col("__open"))).cast("long"))
    kept = [c for c in cells.columns if c not in ("__low", "__high", "__open")]
    return offers.groupBy(*kept, "__low").agg(F.sum("__won").alias("__won")).select(*kept, (F.col("__low") + F.col("__won")).alias(seats))


def _digest(id_: Column, text: Column, seed: str) -> Column:
    return F.md5(F.concat_ws(":", F.lit(seed), F.coalesce(id_.cast("string"), F.lit("null")), F.md5(text)))


def _dealt(rows: DataFrame, targets: DataFrame, shard_words: int) -> DataFrame:
    """``rows`` (``__digest, source`` and more) with their source's figures and their shard."""
    rows = rows.join(targets, F.col("source").eqNullSafe(F.col("__source")), "inner")
    shards = F.floor(F.col("source_size") / shard_words).cast("long") + 1
    return rows.withColumn("__shard", F.conv(F.substring("__digest", 1, 8), 16, 10).cast("long") % shards)


def shard_quotas(rows: DataFrame, targets: DataFrame, repeats: int, block_words: int, group_shards: int, scratch: Scratch) -> DataFrame:
    """``__ring_source, __ring_shard, __ring, __quota``: words of each shard, and how many of them the mix takes."""
    rings = rows.groupBy(F.col("__source").alias("__ring_source"), F.col("__shard").alias("__ring_shard")).agg(F.sum("size").alias("__ring"))
    rings = scratch.keep(rings.withColumn("__group", F.floor(F.col("__ring_shard") / group_shards)))
    named = F.when(F.col("__source").isNull(), 1).otherwise(0)
    parties = targets.where("not full").select("__source", F.col("target").alias("__w"), F.col("house").alias("__house"), named.alias("__last"))
    sources = apportion(parties, [], ["__last", "__source"], "__w", "__house", "__seats").select(F.col("__source").alias("__s"), "__seats")
    groups = rings.groupBy("__ring_source", "__group").agg(F.sum("__ring").alias("__words")).join(sources, F.col("__ring_source").eqNullSafe(F.col("__s")))
    groups = apportion(groups.drop("__s"), ["__ring_source"], ["__group"], "__words", "__seats", "__group_seats").select(F.col("__ring_source").alias("__s"), F.col("__group").alias("__g"), "__group_seats")
    shards = rings.join(groups, F.col("__ring_source").eqNullSafe(F.col("__s")) & (F.col("__group") == F.col("__g"))).drop("__s", "__g")
    shards = apportion(shards, ["__ring_source", "__group"], ["__ring_shard"], "__ring", "__group_seats", "__shard_seats")
    seated = shards.select("__ring_source", "__ring_shard", "__ring", F.least(F.col("__shard_seats") * block_words, F.col("__ring") * repeats).alias("__quota"))
    full = rings.join(targets.where("full").select(F.col("__source").alias("__s")), F.col("__ring_source").eqNullSafe(F.col("__s")), "left_semi")
    return scratch.keep(seated.unionByName(full.select("__ring_source", "__ring_shard", "__ring", (F.col("__ring") * repeats).alias("__quota"))))


def _planned(docs: DataFrame, id_col, text_col, source_col, weights, share_percent, repeats, block_words, shard_words, group_shards, seed, max_broadcast, max_broadcast_rings) -> tuple[DataFrame, DataFrame]:
    """Every row with its quota's ``__rounds``, its shard's ``__over`` words beyond them and its own ``__start``; and the targets."""
    scratch, text = Scratch(docs.sparkSession, "mix"), text_of(text_col)
    sizes = scratch.keep(docs.select(F.col(id_col).alias("__id"), F.col(source_col).alias("source"), word_count(text).alias("size"), _digest(F.col(id_col), text, seed).alias("__digest")))
    targets = scratch.keep(source_targets(sizes, weights, share_percent, repeats, block_words).withColumnRenamed("source", "__source"))
    few = _broadcast_if(targets.select("__source", "source_size", "target"), max_broadcast)
    rows = _dealt(sizes, few, shard_words)
    quotas = _broadcast_if(shard_quotas(rows, targets, repeats, block_words, group_shards, scratch), max_broadcast_rings)
    rows = rows.join(quotas, F.col("__source").eqNullSafe(F.col("__ring_source")) & (F.col("__shard") == F.col("__ring_shard"))).drop("__ring_source", "__ring_shard")
    order = Window.partitionBy("__source", "__shard").orderBy("__digest", "size", "__id").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("__start", F.coalesce(F.sum("size").over(order), F.lit(0)))
    rounds = F.when(F.col("__ring") > 0, F.floor(F.col("__quota") / F.col("__ring"))).otherwise(0).cast("long")
    return rows.withColumn("__rounds", rounds).withColumn("__over", F.col("__quota") - F.col("__rounds") * F.col("__ring")), few


def _broadcast_if(df: DataFrame, most: int) -> DataFrame:
    """Marked for broadcast if it has at most that many rows; joined by shuffle beyond."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def mix(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights=WEIGHTS,
    share_percent: int = 150, repeats: int = 2, block_words: int = 16, shard_words: int = 1 << 16, group_shards: int = 1 << 12, seed: str = "mix-1",
    max_broadcast: int = 10_000, max_broadcast_rings: int = 200_000,
) -> DataFrame:
    """One row per document: id, ``size``, ``source_size``, ``target``, ``taken``.

    A null or empty text has size 0 and takes 0; so does every document of a
    source without words.  A null source is a source of its own, last in order.
    Rows are dealt and ordered by id (null: the text ``null``) and text; rows
    equal in both are interchangeable.  The sources' table is broadcast if it has
    at most ``max_broadcast`` rows, the shards' if at most ``max_broadcast_rings``;
    else they are joined by shuffle.
    """
    rows, _ = _planned(docs, id_col, text_col, source_col, weights, share_percent, repeats, block_words, shard_words, group_shards, seed, max_broadcast, max_broadcast_rings)
    taken = F.col("__rounds") * F.col("size") + F.greatest(F.lit(0), F.least(F.col("size"), F.col("__over") - F.col("__start")))
    return rows.select(F.col("__id").alias(id_col), "size", "source_size", "target", taken.cast("long").alias("taken"))


def mixed_texts(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights=WEIGHTS,
    share_percent: int = 150, repeats: int = 2, block_words: int = 16, shard_words: int = 1 << 16, group_shards: int = 1 << 12, seed: str = "mix-1",
    max_broadcast: int = 10_000, max_broadcast_rings: int = 200_000,
) -> DataFrame:
    """The mixed corpus: whole copies as often as taken, then a last part cut after the words that are left.

    All documents of a shard get its whole rounds; those before the place where
    the rest of its quota ends get one more, the one at that place a part.  So a
    shard's figures are one row, and texts are joined with those, not with other
    rows of the same number: they are not shuffled unless the shards are more
    than ``max_broadcast_rings``.  A part keeps its words, joined by one space.
    Documents of no words take part with one copy each, as they weigh nothing.  Rows
    that repeat an id and its text share a place and are cut alike.
    """
    rows, targets = _planned(docs, id_col, text_col, source_col, weights, share_percent, repeats, block_words, shard_words, group_shards, seed, max_broadcast, max_broadcast_rings)
    place = F.struct("__digest", "size", F.coalesce("__id", F.lit(None)).alias("__id"))
    inside = (F.col("__start") <= F.col("__over")) & (F.col("__over") < F.col("__start") + F.col("size"))
    rings = rows.groupBy(F.col("__source").alias("__ring_source"), F.col("__shard").alias("__ring_shard")).agg(
        F.max("__rounds").alias("__rounds"), F.min(F.when(inside, place)).alias("__end"), F.min(F.when(inside, F.col("__over") - F.col("__start"))).alias("__part")
    )
    rings = _broadcast_if(Scratch(docs.sparkSession, "rings").keep(rings), max_broadcast_rings)
    texts = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("__row"), F.col(id_col).alias("__id"), F.col(source_col).alias("source"), word_count(text_of(text_col)).alias("size"), _digest(F.col(id_col), text_of(text_col), seed).alias("__digest"))
    texts = _dealt(texts, targets, shard_words)
    joined = texts.join(rings, F.col("__source").eqNullSafe(F.col("__ring_source")) & (F.col("__shard") == F.col("__ring_shard")))
    before, at = F.coalesce(place < F.col("__end"), F.lit(False)), F.coalesce(place.eqNullSafe(F.col("__end")), F.lit(False))
    whole = F.when(F.col("size") == 0, 1).otherwise(F.col("__rounds") + before.cast("int")).cast("int")
    part = F.when(at & (F.col("size") > 0), F.col("__part")).otherwise(0).cast("int")
    cuts = F.concat(F.array_repeat(F.lit(-1), whole), F.when(part > 0, F.array(part)).otherwise(F.array().cast("array<int>")))
    joined = joined.withColumn("__cut", F.explode(cuts))
    old = F.col("__row")[text_col]
    words = F.split(F.trim(F.regexp_replace(old, GAP, " ")), " ")
    text = F.when(F.col("__cut") < 0, old).otherwise(F.array_join(F.slice(words, 1, F.greatest(F.col("__cut"), F.lit(1))), " "))
    columns = {c: F.col("__row")[c].alias(c) for c in docs.columns} | {text_col: text.alias(text_col)}
    if "n_chars" in docs.columns:
        columns["n_chars"] = F.when(F.col("__cut") < 0, F.col("__row")["n_chars"]).otherwise(F.char_length(text)).cast("long").alias("n_chars")
    return joined.select(*columns.values())
