"""Mixing sources to target weights: Sainte-Lague apportionment of equal-token blocks.

Targets: each source's share of all tokens by weight, at most ``most`` times its own size, what is above shared
again by weight among the rest until none is above.  Blocks of equal tokens go to sources by highest quotients
(target divided by 1, 3, 5 ...), then within each source to its shards by the shards' sizes in the same way.  A
shard takes whole passes over its documents while its quota lasts and then, in seeded order, blocks to the end of the
quota, which may take part of one document.

Null texts have size 0; a null source is a source of its own, ordered last.  Repeated rows are documents of their
own, ordered together.  Equal quotients go to the first source by code point (null last) or the first shard.  Without tokens at all
targets are 0.  An empty table gives an empty result; other columns are ignored.  The same seed gives the same mix,
whatever the partitioning.

At scale: one pass over the text yields a short row per document; a source is split into shards of about
``shard_docs`` documents before anything is ordered, so no source is one task's work, and sums are pre-aggregated.
Quotients are compared only near the cut: the divisor of the apportionment differs from the plain one by at most
half a block per party, so every party has a handful of candidate blocks, however many blocks there are.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import n_words, staged

SEED = 20240101


def apportion(parties: DataFrame, group: list[str], party: list[Column], weight: str, seats: str) -> DataFrame:
    """``parties`` with a BIGINT column ``quota``: ``seats`` of each group dealt by highest quotients of ``weight``.

    With n parties the divisor that deals N seats lies within n/(2N) of the plain share, so a party surely has the
    seats below that range and surely none above it; only those between are ranked.
    """
    all_of = Window.partitionBy(*group) if group else Window.partitionBy(F.lit(0))
    w, n = F.col(weight).cast("double"), F.count("*").over(all_of)
    share = F.when(F.col("__total") > 0, F.col("__seats") * w / F.col("__total")).otherwise(F.lit(0.0))
    slack = F.col("__n") / (2 * F.greatest(F.col("__seats"), F.lit(1)))
    known = parties.withColumns({"__total": F.sum(w).over(all_of), "__n": n, "__seats": F.col(seats).cast("bigint")})
    known = known.withColumn("__share", share)
    known = known.withColumn("__low", F.greatest(F.lit(0), F.floor(F.col("__share") * (1 - slack)) - 2).cast("bigint"))
    known = known.withColumn("__high", (F.ceil(F.col("__share") * (1 + slack)) + 2).cast("bigint"))
    known = known.withColumn("__open", F.col("__seats") - F.sum("__low").over(all_of))
    tried = known.withColumn("__k", F.explode(F.sequence(F.col("__low"), F.col("__high"))))
    rank = F.row_number().over(all_of.orderBy((w / (2 * F.col("__k") + 1)).desc(), *party, "__k"))
    won = (F.col("__rank") <= F.col("__open")) & (w > 0)
    dealt = tried.withColumn("__rank", rank).withColumn("__won", won.cast("bigint"))
    keep = [c for c in parties.columns]
    return dealt.groupBy(*keep).agg((F.min("__low") * F.max((w > 0).cast("bigint")) + F.sum("__won")).alias("quota"))


def targets(sources: DataFrame, share: float = 1.0, most: int = 3) -> DataFrame:
    """``sources(source, source_size)`` with ``weight`` 1, 2, 3, repeating, by code point, and ``target``."""
    order = Window.orderBy(F.col("source").asc_nulls_last())
    s = sources.withColumn("weight", (F.pmod(F.row_number().over(order) - 1, F.lit(3)) + 1).cast("double"))
    # Capped sources are those with the smallest cap per weight.  After the first k in that order are capped, the
    # others get (total - caps) / weights each; the level is where the next one's cap is not below that.
    cap = (F.col("source_size") * most).cast("double")
    s = s.withColumn("cap", cap).withColumn("total", (F.sum("source_size").over(Window.partitionBy(F.lit(0))) * share).cast("double"))
    before = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    left = F.col("total") - F.coalesce(F.sum("cap").over(before), F.lit(0.0))
    weights = F.sum("weight").over(Window.partitionBy(F.lit(0))) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    s = s.withColumn("level", left / weights)
    s = s.withColumn("place", F.row_number().over(Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())))
    fits = F.when(F.col("level") * F.col("weight") <= F.col("cap"), F.struct("place", "level"))
    holds = F.min(fits).over(Window.partitionBy(F.lit(0)))["level"]  # of the first in that order
    target = F.least(F.col("cap"), F.coalesce(holds, F.lit(float("inf"))) * F.col("weight"))
    return s.select("source", "source_size", F.col("weight").cast("int").alias("weight"), target.alias("target"))


def mix(docs: DataFrame, share: float = 1.0, most: int = 3, block: int = 64, shard_docs: int = 512, seed: int = SEED) -> DataFrame:
    """doc_id, size, source, source_size, target, taken for every row of ``docs(doc_id, text, source)``."""
    sized = staged(docs.select("doc_id", "source", n_words("text").alias("size")), "sizes")
    sources = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("docs"))
    counts = sources.select(F.col("source").alias("s"), F.greatest(F.lit(1), F.ceil(F.col("docs") / shard_docs)).cast("bigint").alias("shards"))
    want = targets(sources.drop("docs"), share, most)
    seats = F.floor(F.sum("target").over(Window.partitionBy(F.lit(0))) / block + 0.5).cast("bigint")
    want = apportion(want.withColumn("seats", seats), [], [F.col("source").asc_nulls_last()], "target", "seats")
    want = want.select("source", "source_size", "target", (F.col("quota")).alias("blocks"))
    token = F.md5(F.concat_ws("|", F.lit(str(seed)), F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))))
    slot = F.conv(F.substring(token, 1, 8), 16, 10).cast("bigint")
    placed = sized.join(counts, F.col("source").eqNullSafe(F.col("s"))).withColumn("token", token)
    placed = placed.withColumn("shard", F.pmod(slot, F.col("shards"))).drop("s", "shards")
    shards = placed.groupBy("source", "shard").agg(F.sum("size").alias("shard_size"))
    given = want.select(F.col("source").alias("s"), "source_size", "target", "blocks")
    shards = shards.join(given, F.col("source").eqNullSafe(F.col("s"))).drop("s")
    shards = apportion(shards, ["source"], [F.col("shard")], "shard_size", "blocks")
    shards = shards.select(
        F.col("source").alias("s"), F.col("shard").alias("k"), "source_size", "target", "shard_size",
        F.least(F.col("quota") * block, F.col("shard_size") * most).alias("words"),
    )
    order = Window.partitionBy("source", "shard").orderBy("token", "doc_id", "size")
    before = F.coalesce(F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = placed.withColumn("before", before)
    joined = placed.join(shards, F.col("source").eqNullSafe(F.col("s")) & (F.col("shard") == F.col("k")))
    passes = F.when(F.col("shard_size") > 0, F.expr("words div shard_size")).otherwise(F.lit(0))
    rest = F.when(F.col("shard_size") > 0, F.expr("words % shard_size")).otherwise(F.lit(0))
    part = F.least(F.greatest(rest - F.col("before"), F.lit(0)), F.col("size"))  # the quota may end inside a document
    taken = F.least(F.col("size") * passes + part, F.col("size") * most).cast("bigint")
    return joined.select("doc_id", "size", "source", "source_size", "target", taken.alias("taken"))


def mixed(docs: DataFrame, share: float = 1.0, most: int = 3, seed: int = SEED) -> DataFrame:
    """The documents as the mix takes them, one row for each time; all columns stay, documents not taken go.

    A document taken in part counts as a time if that is half of it or more; one without words stays once.
    """
    taken = mix(docs, share, most, seed=seed)
    times = F.when(F.col("size") > 0, F.expr("(2 * taken + size) div (2 * size)")).otherwise(F.lit(1))
    times = taken.groupBy(F.col("doc_id").alias("__id")).agg(F.max(times).cast("int").alias("__times"))
    joined = docs.join(times, F.col("doc_id").eqNullSafe(F.col("__id"))).filter("__times > 0")
    return joined.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__times")))).select(*docs.columns)
