"""Mixing sources to target weights by Sainte-Lague apportionment of equal-token blocks (DataFrame functions only).

1. Sizes: words of every whole text, staged as a narrow table.
2. Targets: sources, ordered by code point (null last), weigh 5, 2, 1, 5, 2, 1, ...; they share the total by weight,
   and a source that would pass ``max_repeats`` times its size stops there, the excess being shared again (the closed
   form of that water filling, by one sort of the sources).
3. Seats: words are cut into blocks of a fixed length, or of a hundredth of the target for a source too small for
   that; the sources of one length get whole numbers of blocks by highest quotients target / (2 s + 1).  Each source's blocks are then shared over its shards (seeded hash of the document; as
   many as its own words fill) by the same rule, with the shard's blocks as votes, which gives integer quotas per shard.
4. Selection: a shard lays its documents out in seeded order and cuts that stream into blocks.  A quota of q over n
   blocks takes every block q div n times and q mod n of them once more, chosen by systematic sampling from a seeded
   start.  Both the rank of a block among the chosen and the words before a position are closed forms, so no block is
   ever a row and the work per document is constant.

Defined results: null, empty and blank texts have size 0 and are taken 0 words; a source without words gets target 0;
repeated rows are separate documents; empty input gives empty output; the same seed gives the same mix whatever the
partitioning; columns of any name pass through :func:`mix`, where the caller's columns live in one struct.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import WORD, n_words, staged

#: Weights of the sources in order, repeating (fixed values of the contract).
WEIGHTS = (5, 2, 1)


def source_targets(sizes: DataFrame, source: str = "source", size: str = "size", weights: tuple[int, ...] = WEIGHTS, max_repeats: int = 3) -> DataFrame:
    """One row per source: ``source, source_size, target``.  The source table is small; its windows see sources, never documents."""
    sources = sizes.groupBy(source).agg(F.sum(size).alias("source_size"))
    everyone = W.orderBy(F.col(source).isNull(), F.col(source))
    k = F.row_number().over(everyone) - 1
    sources = sources.withColumn("_w", F.element_at(F.array(*[F.lit(w).cast("long") for w in weights]), (k % len(weights) + 1).cast("int")))
    ratio = F.col("source_size") * max_repeats / F.col("_w")
    by_ratio = W.orderBy(ratio, F.col(source).isNull(), F.col(source))
    before, rest = by_ratio.rowsBetween(W.unboundedPreceding, -1), by_ratio.rowsBetween(0, W.unboundedFollowing)
    whole = W.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    capped = F.coalesce(F.sum("source_size").over(before), F.lit(0)) * max_repeats
    level = (F.sum("source_size").over(whole) - capped) / F.sum("_w").over(rest)
    sources = sources.withColumn("_level", level).withColumn("_free", ratio >= F.col("_level"))
    final = F.min(F.when(F.col("_free"), F.struct(ratio.alias("r"), F.col("_level").alias("level")))).over(whole)["level"]
    return sources.select(source, "source_size", F.least(F.col("_w") * final, (F.col("source_size") * max_repeats).cast("double")).alias("target"))


def sainte_lague(votes: DataFrame, group: list[str], key: list[str], vote: str, seats: str, out: str = "quota") -> DataFrame:
    """Adds ``out``: whole numbers of the group's ``seats`` by highest quotients vote / (2 s + 1); ties go to the smaller key.

    The first guess rounds vote / divisor, which is the rule's own outcome for some number of seats near the wanted
    one.  The difference is at most half the rows, and only the few quotients around the edge are ranked, so the work
    grows with the rows, not with the seats.
    """
    g = W.partitionBy(*group) if group else W.partitionBy(F.lit(0))
    total = F.sum(vote).over(g)
    share = F.when(total > 0, F.floor(F.col(vote) * F.col(seats) / total + 0.5)).otherwise(0).cast("long")
    df = votes.withColumn("_q", share).withColumn("_gap", F.col(seats) - F.sum("_q").over(g))
    df = df.withColumn("_gap", F.when(F.col(vote) > 0, F.col("_gap")).otherwise(0))
    gap = F.abs(F.col("_gap"))
    reach = F.ceil((F.col("_q") + 1) * (gap + F.count("*").over(g)) / F.greatest(F.col(seats), F.lit(1))) + 1
    df = df.withColumn("_reach", F.least(reach, F.greatest(gap - 1, F.lit(0))).cast("long"))
    steps = F.when(F.col("_gap") == 0, F.array(F.lit(0).cast("long"))).otherwise(F.sequence(F.lit(0).cast("long"), F.col("_reach")))
    edge = df.select("*", F.explode(steps).alias("_j"))
    up = F.col("_gap") > 0
    seat = F.when(up, F.col("_q") + F.col("_j")).otherwise(F.col("_q") - 1 - F.col("_j"))
    edge = edge.withColumn("_quotient", F.when(seat >= 0, F.col(vote) / (2 * seat + 1)))
    order = F.when(up, -F.col("_quotient")).otherwise(F.col("_quotient"))
    name = F.struct(*[x for c in key for x in (F.col(c).isNull().alias(f"no_{c}"), F.col(c))])
    rank = F.row_number().over(g.orderBy(order.asc_nulls_last(), F.when(up, name).asc_nulls_last(), name.desc(), "_j"))
    won = (F.col("_quotient").isNotNull() & (rank <= F.abs(F.col("_gap")))).cast("long")
    edge = edge.withColumn("_won", won)
    back = [c for c in votes.columns]
    counted = edge.groupBy(*back).agg(F.max("_q").alias("_q"), F.max("_gap").alias("_gap"), F.sum("_won").alias("_n"))
    return counted.select(*back, (F.col("_q") + F.when(F.col("_gap") > 0, F.col("_n")).otherwise(-F.col("_n"))).alias(out))


def seeded(seed: int, *parts: Column) -> Column:
    """60 bits of a hash that every engine has."""
    text = F.concat_ws("|", F.lit(str(seed)), *[F.coalesce(p.cast("string"), F.lit("~")) for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")


def _block(x: Column) -> Column:
    """The block that holds word ``x`` of a shard; the last block also holds what is left over."""
    return F.least(F.floor(x / F.col("_len")), F.col("_n") - 1)


def _ranked(b: Column) -> Column:
    """Chosen blocks before block ``b`` under systematic sampling."""
    rest, n, start = F.col("_rest"), F.col("_n"), F.col("_start")
    return F.floor((b + start) * rest / n) - F.floor(start * rest / n)


def _chosen(b: Column) -> Column:
    return _ranked(b + 1) > _ranked(b)


def _taken_before(x: Column) -> Column:
    """Words of chosen blocks in the first ``x`` words of a shard (closed form)."""
    k = _block(x)
    inside = F.when(_chosen(k), x - k * F.col("_len")).otherwise(0)
    return (_ranked(k) * F.col("_len") + inside).cast("long")


def plan_mix(docs: DataFrame, keep: list[str], seed: int = 7, source: str = "source", text: str | Column = "text", max_repeats: int = 3,
             block_words: int = 256, shard_docs: int = 512, max_shards: int = 65_536, shard_blocks: int = 32, common_block: bool = False, weights: tuple[int, ...] = WEIGHTS) -> DataFrame:
    """``keep`` columns with ``size, source_size, target, taken`` and the pieces of the shard's plan that :func:`mix` needs.

    ``shard_docs`` is the usual number of documents of a shard until ``max_shards`` is reached, after which shards grow.
    A source has only as many shards as leave each ``shard_blocks`` blocks of its own words, so that a seat delivers about
    one block whatever the corpus around a source; texts without words take no part and are spread over all shards.
    ``common_block`` cuts all sources by the length that suits the smallest one, as the SQL of ``op4`` does.
    """
    id_col, body = keep[0], F.col(text) if isinstance(text, str) else text
    columns = list(dict.fromkeys([*keep, source]))
    narrow = list(dict.fromkeys([id_col, source]))
    sizes = staged(docs.select(*narrow, n_words(body).alias("size")), "sizes")
    n_docs = sizes.count()
    shards = max(1, min(max_shards, -(-n_docs // shard_docs)))
    targets = staged(source_targets(sizes, source, weights=weights, max_repeats=max_repeats), "targets")
    if common_block:
        low = targets.where(F.col("target") > 0).agg(F.min("target").alias("t"), F.sum("source_size").alias("s")).first()
        length = max(1, min(block_words, int((low["t"] or 1) // 100)))
        total = (2 * (low["s"] or 0) + length) // (2 * length)
        targets = targets.withColumn("_len", F.lit(length).cast("long")).withColumn("_seats", F.lit(total).cast("long"))
    else:
        targets = targets.withColumn("_len", F.greatest(F.lit(1), F.least(F.lit(block_words), F.floor(F.col("target") / 100))).cast("long"))
        wanted = F.sum("target").over(W.partitionBy("_len"))
        targets = targets.withColumn("_seats", F.coalesce(F.floor(wanted / F.col("_len") + 0.5), F.lit(0)).cast("long"))
    seats = sainte_lague(targets, ["_len"], [source], "target", "_seats", "_source_quota")
    own = F.floor(F.col("source_size") / (shard_blocks * F.col("_len")))
    seats = seats.withColumn("_shards", F.greatest(F.lit(1).cast("long"), F.least(F.lit(shards).cast("long"), own)))
    seats = staged(seats.drop("_seats"), "seats").withColumnRenamed(source, "_source")
    several = seats.where(F.col("_shards") > 1).select(F.col("_source").alias("_several"), "_shards")
    several = F.broadcast(several) if several.count() <= 100_000 else several
    seats = seats.drop("_shards")

    def shard(df: DataFrame) -> DataFrame:
        df = df.join(several, F.col(source).eqNullSafe(F.col("_several")), "left")
        among = F.when(F.col("size") > 0, F.coalesce("_shards", F.lit(1).cast("long"))).otherwise(shards)
        return df.withColumn("_shard", (seeded(seed, F.col(id_col)) % among).cast("int")).withColumn("_order", seeded(seed + 1, F.col(id_col))).drop("_several", "_shards")

    shard_words = shard(sizes).groupBy(source, "_shard").agg(F.sum("size").alias("_words"))
    shard_words = shard_words.join(F.broadcast(seats) if seats.count() <= 100_000 else seats, F.col(source).eqNullSafe(F.col("_source"))).drop("_source")
    n = F.greatest(F.lit(1).cast("long"), F.floor(F.col("_words") / F.col("_len")))
    votes = "_words"
    if not common_block:  # blocks hold a little more than their length: the seats of a source follow what its blocks really hold
        shard_words = shard_words.withColumn("_votes", F.when(F.col("_words") > 0, n).otherwise(0).cast("long"))
        held = F.sum("_votes").over(W.partitionBy(source)) / F.col("source_size")
        real = F.floor(F.col("_source_quota") * F.col("_len") * held + 0.5).cast("long")
        shard_words = shard_words.withColumn("_source_quota", F.coalesce(F.when(F.col("source_size") > 0, real), F.lit(0).cast("long")))
        votes = "_votes"
    quotas = sainte_lague(shard_words, [source], ["_shard"], votes, "_source_quota", "_quota")
    quotas = quotas.withColumn("_n", n).withColumn("_quota", F.least(F.col("_quota"), n * max_repeats))
    quotas = quotas.withColumn("_start", seeded(seed + 2, F.col(source), F.col("_shard")) % F.col("_n"))
    quotas = staged(quotas.withColumnRenamed(source, "_source").withColumnRenamed("_shard", "_in"), "quotas")

    wide = set(columns) - set(narrow)
    placed = shard(docs.select(*columns, n_words(body).alias("size")) if wide else sizes)
    stream = W.partitionBy(source, "_shard").orderBy("_order", id_col, "size", *sorted(wide))
    # Equal ids are laid out by size, then by the rest of the row.
    placed = placed.withColumn("_end", F.sum("size").over(stream.rowsBetween(W.unboundedPreceding, 0)))
    df = placed.join(quotas, F.col(source).eqNullSafe(F.col("_source")) & (F.col("_shard") == F.col("_in")))  # one row a shard and source
    df = df.withColumn("_first", F.col("_end") - F.col("size"))
    df = df.withColumn("_all", F.floor(F.col("_quota") / F.col("_n"))).withColumn("_rest", F.col("_quota") % F.col("_n"))
    taken = F.col("_all") * F.col("size") + _taken_before(F.col("_end")) - _taken_before(F.col("_first"))
    return df.select(*keep, "size", "source_size", "target", F.when(F.col("size") > 0, taken).otherwise(0).cast("long").alias("taken"),
                     "_first", "_all", "_rest", "_n", "_start", "_len")


def mix(docs: DataFrame, id_col: str = "doc_id", source: str = "source", text: str = "text", **options) -> DataFrame:
    """The mixed corpus with the columns of ``docs``: each document as many whole times as its blocks were taken, and
    once more with the words of those of its blocks that were taken once more (the white space before a word goes with
    it).  Texts are shuffled once, to their shard.
    """
    columns = docs.columns
    rows = docs.select(F.col(f"`{id_col}`").alias("_id"), F.col(f"`{source}`").alias("_from"), F.struct(*[F.col(f"`{c}`") for c in columns]).alias("_row"))
    plan = plan_mix(rows, ["_id", "_from", "_row"], source="_from", text=F.col("_row")[text], **options).where(F.col("taken") > 0)
    body = F.col("_row")[text]
    pieces = F.regexp_extract_all(body, F.lit(f"[\\x20\\x09-\\x0D]*{WORD}"), F.lit(0))
    part = F.array_join(F.filter(pieces, lambda _, i: _chosen(_block(F.col("_first") + i))), "")
    again = F.when(F.col("_rest") > 0, F.array(part)).otherwise(F.array().cast("array<string>"))
    copies = F.filter(F.concat(F.array_repeat(body, F.col("_all").cast("int")), again), lambda t: t != "")
    mixed = plan.select("_row", F.explode(copies).alias("_new"))
    return mixed.select(*[F.col("_new").alias(c) if c == text else F.col("_row")[c].alias(c) for c in columns])
