"""Exact line dedup across documents [native]: first occurrences by range partitioning.

A line's key is the line without ASCII white space at its ends and with A-Z
lower-cased. A key of at least ``min_chars`` code points that stands in two or
more documents keeps its lines in the smallest document id alone; repeats inside
that document stay. No text is shuffled to find this out, only 128-bit key
hashes; each document gets back a compressed keep bitmap.

The hashed lines are written once into the shared folder (when the query is made); counts, range borders and
the sorted stream are taken from there. A frequent key (one key may hold a third of
all lines) is cut into slices by document: no slice holds more than about a quarter of
an average partition, and the list of such keys is at most four times the partitions.

Defined results: a null or empty text is one empty line and keeps it; a row with
a null ``doc_id`` takes no part and keeps all its lines; repeated rows with one
``doc_id`` count as one document, and each row comes back; extra columns are carried
through whatever their names, but for ``n_lines`` and ``n_dropped``, which are set; an
empty table gives an empty result.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dyadic.llm.common import free_names, fresh_folder, remove_folder, written

WHITE = "".join(map(chr, (0x20, *range(0x09, 0x0E))))
#: Slices of an average partition's size: a key with more lines than one of these is cut.
SLICES_A_PARTITION = 4
#: Frequent keys that are broadcast; beyond it (a quarter as many partitions) they are joined by a shuffle.
BROADCAST_KEYS = 1_000_000


def line_key(line: Column) -> Column:
    return F.translate(F.btrim(line, F.lit(WHITE)), string.ascii_uppercase, string.ascii_lowercase)


def split_lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def hashed_lines(docs: DataFrame, min_chars: int) -> DataFrame:
    """(doc_id, tag, pos, h1, h2) of every line whose key is long enough."""
    lines = docs.where(F.col("doc_id").isNotNull()).select("doc_id", F.xxhash64("text").alias("tag"), F.posexplode(split_lines(F.col("text"))).alias("pos", "line"))
    lines = lines.select("doc_id", "tag", "pos", line_key(F.col("line")).alias("key")).where(F.length("key") >= min_chars)
    return lines.select("doc_id", "tag", "pos", F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(7), F.col("key")).alias("h2"))


def keep_bitmaps(docs: DataFrame, min_chars: int = 10) -> DataFrame:
    """(doc_id, tag, drops, n_dropped): for documents that lose lines, the words of 64 lines that are not all kept.

    ``drops`` lists (word, bits) in order of word; a set bit is a dropped line,
    a word that is absent keeps all its lines.
    """
    spark = docs.sparkSession
    folder = fresh_folder(spark, "lines")
    lines = written(hashed_lines(docs, min_chars), folder)
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    slice_rows = max(1, lines.count() // (SLICES_A_PARTITION * parts))
    # Frequent keys with their first document, found after map-side sums: fewer than lines / slice_rows.
    counts = lines.groupBy("h1", "h2").agg(F.count("*").alias("n"), F.min("doc_id").alias("hot_first")).where(F.col("n") > slice_rows)
    hot = counts.select("h1", "h2", "hot_first", F.ceil(F.col("n") / slice_rows).alias("slices"))
    sliced = lines.join(F.broadcast(hot) if SLICES_A_PARTITION * parts <= BROADCAST_KEYS else hot, ["h1", "h2"], "left")
    sliced = sliced.withColumn("slice", F.coalesce(F.pmod(F.xxhash64("doc_id"), F.col("slices")), F.lit(0)))
    ordered = sliced.repartitionByRange(parts, "h1", "h2", "slice").sortWithinPartitions("h1", "h2", "slice", "doc_id", "pos")
    stream = Window.partitionBy("h1", "h2", "slice").orderBy("doc_id", "pos").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    dropped = ordered.withColumn("first", F.coalesce("hot_first", F.first("doc_id").over(stream))).where(F.col("doc_id") > F.col("first"))
    bits = dropped.groupBy("doc_id", "tag", F.shiftright("pos", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, pos % 64)")).alias("bits"))
    maps = bits.groupBy("doc_id", "tag").agg(F.sort_array(F.collect_list(F.struct("word", "bits"))).alias("drops"), F.sum(F.bit_count("bits")).cast("long").alias("n_dropped"))
    out = written(maps, fresh_folder(spark, "bitmaps"))
    remove_folder(spark, folder)
    return out


def kept_lines(lines: Column, drops: Column) -> Column:
    """The lines that a bitmap keeps: the sparse words are laid out as an array, so each look-up is one access."""
    gap = lambda x, i: x["word"] - F.when(i == 0, -1).otherwise(F.get(drops, i - 1)["word"]) - 1
    words = F.flatten(F.transform(drops, lambda x, i: F.concat(F.array_repeat(F.lit(0).cast("long"), gap(x, i).cast("int")), F.array(x["bits"]))))
    bit = lambda i: F.call_function("shiftleft", F.lit(1).cast("long"), i % 64)
    return F.filter(lines, lambda _, i: F.coalesce(F.get(words, F.shiftright(i, 6)).bitwiseAND(bit(i)), F.lit(0).cast("long")) == 0)


def dedup_lines(docs: DataFrame, min_chars: int = 10) -> DataFrame:
    """All columns of ``docs`` with ``text`` replaced by the kept lines, plus n_lines and n_dropped."""
    doc, tag, drops, gone = free_names(docs.columns, "doc_of", "tag_of", "drops", "gone")
    maps = keep_bitmaps(docs, min_chars).toDF(doc, tag, drops, gone).hint("shuffle_hash")
    joined = docs.join(maps, (F.col("doc_id") == F.col(doc)) & (F.xxhash64("text") == F.col(tag)), "left")
    clash = [c for c in ("n_lines", "n_dropped") if c in docs.columns]
    lines = split_lines(F.col("text"))
    text = F.when(F.col(gone).isNull(), F.coalesce("text", F.lit(""))).otherwise(F.array_join(kept_lines(lines, F.col(drops)), "\n"))
    keep = [text.alias("text") if c == "text" else F.col(f"`{c}`") for c in docs.columns if c not in clash]
    return joined.select(*keep, F.size(lines).cast("long").alias("n_lines"), F.coalesce(gone, F.lit(0).cast("long")).alias("n_dropped"))
