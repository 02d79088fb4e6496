"""Sharding by proportional stratified interleaving.

Rows are shuffled by a seeded digest inside each source, take their fractional rank there, are ordered by it
over all sources, and that order is cut into runs of equal length: each shard then holds each source's share.

No task ever holds a source.  Digests are uniform, so their first characters cut a source into even cells;
a small table of counts by cell gives each cell its first rank, and ranks are local to a cell.  Fractional
ranks are uniform too, so a second table of counts by cell of fractional rank gives global positions.

Law `rows`: shard counts are at most one apart.  Defined cases: a null source is a source of its own; a null
text has size 1 and the checksum of nothing; repeated rows all get places (ties fall to the doc_id, then the
size and checksum); empty in, empty out; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .storage import staged


def _starts(counts: DataFrame, within: list[str], cell: str) -> DataFrame:
    w = Window.partitionBy(*within).orderBy(cell).rowsBetween(Window.unboundedPreceding, -1)
    return counts.withColumn("start", F.coalesce(F.sum("c").over(w), F.lit(0)))


def interleaved_shards(docs: DataFrame, shards: int = 8, seed: str = "shuffle-1", cells: int = 4096) -> DataFrame:
    """Per row: doc_id, size, text_crc32, law, shard, slot, grown_shard, source."""
    body = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), (F.octet_length(body) + F.lit(1)).cast("long").alias("size"), F.crc32(F.encode(body, "utf-8")).alias("text_crc32"))
    rows = rows.withColumn("draw", F.md5(F.concat_ws("|", F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit("null")))))
    rows = staged(rows.withColumn("cell", F.pmod(F.conv(F.substring("draw", 1, 6), 16, 10).cast("long") * cells / F.lit(1 << 24), F.lit(cells)).cast("long")), "drawn")
    per = rows.groupBy("source", "cell").agg(F.count("*").alias("c")).withColumn("of", F.sum("c").over(Window.partitionBy("source")))
    start = _starts(per, ["source"], "cell").select(F.col("source").alias("s"), F.col("cell").alias("k"), "start", "of")
    at = Window.partitionBy("source", "cell").orderBy("draw", "doc_id", "size", "text_crc32")
    ranked = rows.withColumn("r", F.row_number().over(at)).join(start, F.expr("source <=> s AND cell = k")).drop("s", "k")
    # 2r-1 of 2n: the middle of the rank's slice of [0, 1).
    ranked = staged(ranked.withColumn("part", (2 * (F.col("start") + F.col("r")) - 1) / (2.0 * F.col("of"))).withColumn("cell", F.floor(F.col("part") * cells)).select("doc_id", "source", "size", "text_crc32", "draw", "part", "cell"), "ranked")
    each = ranked.groupBy("cell").agg(F.count("*").alias("c")).withColumn("one", F.lit(1))
    offset = _starts(each, ["one"], "cell").withColumn("n", F.sum("c").over(Window.partitionBy("one"))).select("cell", "start", "n")
    order = Window.partitionBy("cell").orderBy("part", "draw", "source", "doc_id", "size", "text_crc32")
    placed = ranked.withColumn("r", F.row_number().over(order)).join(F.broadcast(offset), "cell").withColumn("pos", F.col("start") + F.col("r") - 1)
    placed = placed.withColumn("shard", F.floor((shards * F.col("pos") + shards - 1) / F.col("n")).cast("int"))
    first = F.floor(F.col("shard") * F.col("n") / shards)
    return placed.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", (F.col("pos") - first).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"), "source")
